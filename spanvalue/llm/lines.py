"""Line dedup by winnowing.

A document's lines (those with a word, trimmed) are joined into *grams*: from every line on,
the fewest lines that hold ``gram`` words; a line of that many words is a gram of its own.
Grams are hashed, and of every window - from a line on, the fewest lines that hold
``window`` words - the least hash is a fingerprint, so that two equal windows always choose
the same one: a repeated run of whole lines with ``window`` words or more is found wherever
it stands, a line of ``window`` words also alone. Shorter lines are found if they are a
window's minimum in both places, or stand beside a match.

Every fingerprint is joined to the place where its gram comes first in the corpus, in order
of (document, text hash, line). From there the match is extended both ways over lines that
are equal in both places, up to a line of ``window`` words (which is its own fingerprint) and
``REACH`` lines; within a repeated run fingerprints stand closer than that. Later runs are
deleted. Each deleted line equals one at an earlier place, so the first copy of a line stays.

The places of fingerprints are narrow rows, written once. Firsts are aggregated partially
before they are shuffled. A gram found at more than a thousandth of all places is one of a
thousand at most: those firsts are broadcast, the others meet their places by shuffle, so a
line that a third of all documents share is no hot key.

Rows with the same id and text are one document and are cleaned alike; null ids come first;
a null text has no lines and stays null; blank lines are kept and do not break a run; extra
columns are passed on, whatever their names (a result column whose name is taken gets an
underscore); ids may be of any type that has an order; an empty table gives an empty result.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import SPACES, cut, fresh, spread_join, text_of

#: Words of a gram and of a window; lines of context beside a fingerprint.
GRAM, WINDOW, REACH = 2, 4, 16
_NONE = (1 << 63) - 1


def _numbered(text: Column) -> Column:
    """Lines with a word, trimmed, with their number among all lines."""
    every = F.transform(F.split(text, "\n"), lambda x, i: F.struct(i.alias("i"), F.btrim(x, F.lit(SPACES)).alias("s")))
    return F.filter(every, lambda x: x["s"] != "")


def _fewest(words: Column, at: Column, need: int) -> Column:
    """Lines from ``at`` on that hold ``need`` words, as few as possible; null if the text ends before. Every line has a word."""
    total = F.get(words, at)
    found = F.when(total >= need, F.lit(1))
    for k in range(2, need + 1):
        total = total + F.get(words, at + (k - 1))
        found = found.when(total >= need, F.lit(k))
    return found


def _short(codes: Column, words: Column, window: int) -> Column:
    """The codes before the first line of ``window`` words."""
    long = F.array_position(F.transform(words, lambda x: x >= window), F.lit(True)).cast("int")
    return F.when(long > 0, F.slice(codes, F.lit(1), long - 1)).otherwise(codes)


def places(docs: DataFrame, key: str, text: str, gram: int = GRAM, window: int = WINDOW) -> DataFrame:
    """Fingerprints: id, th (text hash), at and k (first line and lines, among those with a word), a, b (two hashes), up and down (codes of the lines beside)."""
    lines = docs.select(F.col(f"`{key}`").alias("id"), F.xxhash64(f"`{text}`").alias("th"), F.transform(_numbered(text_of(f"`{text}`")), lambda x: x["s"]).alias("s")).filter(F.size("s") > 0)
    words = lambda x: F.size(F.split(x, r"[ \t-\r]+"))
    coded = lines.select("id", "th", "s", F.transform("s", words).alias("w"), F.transform("s", lambda x: F.xxhash64(x)).alias("g"))
    code = lambda j, k: F.conv(F.substring(F.md5(F.array_join(F.slice("s", j + 1, k), "\n")), 1, 15), 16, 10).cast("long")
    sized = coded.select("id", "th", "s", "w", "g", F.transform("w", lambda x, j: _fewest(F.col("w"), j, gram)).alias("k"))
    hashed = sized.select("id", "th", "w", "g", "k", F.transform("k", lambda k, j: F.struct(F.when(k.isNotNull(), code(j, k)).otherwise(F.lit(_NONE)).alias("a"), j.alias("at"))).alias("o"))
    least = F.transform("o", lambda x, j: F.array_min(F.slice("o", j + 1, _fewest(F.col("w"), j, window))))
    minima = F.filter(F.array_distinct(least), lambda x: x.isNotNull())
    chosen = hashed.select("id", "th", "w", "g", "k", "o", minima.alias("m"))
    every = F.when(F.size("m") > 0, F.col("m")).otherwise(F.filter(F.array(F.array_min("o")), lambda x: x["a"] < _NONE))
    spread = chosen.select("id", "th", "w", "g", "k", F.explode(every).alias("x")).select("id", "th", "w", "g", F.col("x.at").alias("at"), F.get("k", F.col("x.at")).alias("k"), F.col("x.a").alias("a"))
    reach = F.least(F.col("at"), F.lit(REACH))
    before = lambda c: F.reverse(F.slice(c, F.col("at") - reach + 1, reach))
    after = lambda c: F.slice(c, F.col("at") + F.col("k") + 1, F.lit(REACH))
    return spread.select(
        "id", "th", "at", "k", "a", F.xxhash64(F.slice("g", F.col("at") + 1, F.col("k"))).alias("b"),
        _short(before("g"), before("w"), window).alias("up"), _short(after("g"), after("w"), window).alias("down"),
    )


def _alike(mine: str, theirs: str) -> Column:
    """Lines from the first on that are equal on both sides."""
    same = F.zip_with(mine, theirs, lambda x, y: F.coalesce(x == y, F.lit(False)))
    stop = F.array_position(same, F.lit(False)).cast("int")
    return F.when(stop > 0, stop - 1).otherwise(F.size(same))


def matches(found: DataFrame) -> DataFrame:
    """Later places of a gram: id, th, low and high (first and last line of the extended match), from the rows of ``places``."""
    found = cut(found)
    first = F.min(F.struct("id", "th", "at", "up", "down")).alias("first")
    firsts = cut(found.groupBy("a", "b", "k").agg(first, F.count(F.lit(1)).alias("copies")).filter("copies > 1"))
    both = spread_join(found, firsts, ["a", "b", "k"], found.count())
    later = both.filter(~F.struct("id", "th", "at").eqNullSafe(F.struct("first.id", "first.th", "first.at")))
    return later.select("id", "th", (F.col("at") - _alike("up", "first.up")).alias("low"), (F.col("at") + F.col("k") - 1 + _alike("down", "first.down")).alias("high"))


def deletions(docs: DataFrame, key: str = "doc_id", text: str = "text", gram: int = GRAM, window: int = WINDOW) -> DataFrame:
    """id, th, gone: the numbers of lines to delete, counted among lines with a word."""
    runs = matches(places(docs, key, text, gram, window)).groupBy("id", "th").agg(F.collect_set(F.struct("low", "high")).alias("runs"))
    return runs.select("id", "th", F.array_distinct(F.flatten(F.transform("runs", lambda x: F.sequence(x["low"], x["high"])))).alias("gone"))


def dedup_lines(docs: DataFrame, key: str = "doc_id", text: str = "text", **options) -> DataFrame:
    """``docs`` with later repeated runs cut out of the text, plus ``n_lines`` and ``n_deleted``."""
    gone = deletions(docs, key, text, **options)
    rows = docs.select(F.struct(*[F.col(f"`{c}`") for c in docs.columns]).alias("row"), F.col(f"`{key}`").alias("key"), F.xxhash64(f"`{text}`").alias("hash"), F.col(f"`{text}`").alias("body"))
    marked = rows.join(gone, F.col("key").eqNullSafe(F.col("id")) & (F.col("hash") == F.col("th")), "left").select("row", "body", "gone", _numbered(text_of("body")).alias("l"))
    numbered = marked.select("row", "body", "l", "gone", F.split("body", "\n").alias("every"), F.transform("gone", lambda j: F.get("l", j)["i"]).alias("out"))
    left = F.array_except(F.transform("every", lambda x, i: i), F.col("out"))
    cleaned = F.when(F.col("out").isNull(), F.col("body")).otherwise(F.array_join(F.transform(left, lambda i: F.get("every", i)), "\n"))
    return numbered.select(
        *[cleaned.alias(c) if c == text else F.col("row").getField(c).alias(c) for c in docs.columns],
        F.size("l").cast("long").alias(fresh(docs.columns, "n_lines")), F.coalesce(F.when(F.col("gone").isNotNull(), F.size("gone")), F.lit(0)).cast("long").alias(fresh(docs.columns, "n_deleted")),
    )


def report(docs: DataFrame, key: str = "doc_id", text: str = "text", **options) -> DataFrame:
    """Per document: key, n_lines, n_deleted, kept_sha256."""
    done = dedup_lines(docs.select(F.col(f"`{key}`"), F.col(f"`{text}`")), key, text, **options)
    return done.select(F.col(f"`{key}`"), *done.columns[2:], F.sha2(text_of(f"`{text}`"), 256).alias("kept_sha256"))


def _beside(name: str, of_mine: str, of_theirs: str) -> str:
    """SQL: equal lines beside a match, on one side."""
    return f"""{name} AS (SELECT m.doc_id, m.p, coalesce(min(o) FILTER (WHERE NOT coalesce(x.t = y.t AND x.c < {WINDOW}, false)) - 1, {REACH}) AS n
  FROM m CROSS JOIN range(1, {REACH + 1}) r(o) LEFT JOIN w x ON x.doc_id = m.doc_id AND x.j = {of_mine} LEFT JOIN w y ON y.doc_id = m.d AND y.j = {of_theirs} GROUP BY ALL)"""


ORACLE = f"""
WITH l AS (SELECT doc_id, i, trim(s, ' ' || chr(9) || chr(10) || chr(11) || chr(12) || chr(13)) AS t, s
           FROM (SELECT doc_id, unnest(string_split(coalesce(text, ''), chr(10))) AS s, unnest(range(len(string_split(coalesce(text, ''), chr(10))))) AS i FROM documents)),
v AS (SELECT doc_id, i, t, len(regexp_split_to_array(t, '[ \\t-\\r]+')) AS c, row_number() OVER (PARTITION BY doc_id ORDER BY i) - 1 AS j FROM l WHERE t <> ''),
w AS (SELECT *, sum(c) OVER (PARTITION BY doc_id ORDER BY j) AS upto FROM v),
gram AS (SELECT a.doc_id, a.j, min(b.j) AS e FROM w a JOIN w b ON a.doc_id = b.doc_id AND b.j BETWEEN a.j AND a.j + {GRAM - 1} AND b.upto - a.upto + a.c >= {GRAM} GROUP BY ALL),
g AS (SELECT gram.doc_id, gram.j, gram.e, string_agg(w.t, chr(10) ORDER BY w.j) AS g FROM gram JOIN w ON w.doc_id = gram.doc_id AND w.j BETWEEN gram.j AND gram.e GROUP BY ALL),
win AS (SELECT a.doc_id, a.j, min(b.j) AS e FROM w a JOIN w b ON a.doc_id = b.doc_id AND b.j BETWEEN a.j AND a.j + {WINDOW - 1} AND b.upto - a.upto + a.c >= {WINDOW} GROUP BY ALL
        UNION ALL SELECT doc_id, 0, max(j) FROM w GROUP BY doc_id HAVING sum(c) < {WINDOW}),
f AS (SELECT DISTINCT doc_id, p FROM (SELECT win.doc_id, win.j, arg_min(g.j, substr(md5(g.g), 1, 15) || lpad(CAST(g.j AS VARCHAR), 9, '0')) AS p FROM win JOIN g ON g.doc_id = win.doc_id AND g.j BETWEEN win.j AND win.e GROUP BY ALL)),
h AS (SELECT f.doc_id, f.p, g.e, g.g, first_value(f.doc_id) OVER o AS d, first_value(f.p) OVER o AS q FROM f JOIN g ON g.doc_id = f.doc_id AND g.j = f.p WINDOW o AS (PARTITION BY g.g ORDER BY f.doc_id, f.p)),
m AS (SELECT * FROM h WHERE d <> doc_id OR q <> p),
{_beside("up", "m.p - o", "m.q - o")},
{_beside("down", "m.e + o", "m.q + m.e - m.p + o")},
x AS (SELECT DISTINCT m.doc_id, unnest(range(CAST(m.p - up.n AS BIGINT), CAST(m.e + down.n + 1 AS BIGINT))) AS j FROM m JOIN up ON up.doc_id = m.doc_id AND up.p = m.p JOIN down ON down.doc_id = m.doc_id AND down.p = m.p),
y AS (SELECT w.doc_id, w.i FROM w JOIN x USING (doc_id, j)),
z AS (SELECT l.doc_id, coalesce(string_agg(l.s, chr(10) ORDER BY l.i) FILTER (WHERE y.i IS NULL), '') AS kept, count(y.i) AS n_deleted, count(*) FILTER (WHERE l.t <> '') AS n_lines
      FROM l LEFT JOIN y ON l.doc_id = y.doc_id AND l.i = y.i GROUP BY l.doc_id)
SELECT doc_id, CAST(n_lines AS BIGINT) AS n_lines, CAST(n_deleted AS BIGINT) AS n_deleted, sha256(kept) AS kept_sha256 FROM z
"""
