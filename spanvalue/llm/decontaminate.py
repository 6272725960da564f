"""Benchmark decontamination: a broadcast set of benchmark n-grams, scanned over documents.

The benchmark's word windows (ten words; an item of fewer words is one window) are hashed
and broadcast. Each document becomes an array of words and an array of window hashes;
the hashes are exploded inside one code-generated pipeline straight into the broadcast
hash join, where the words of a match are compared too, so a hash collision never counts.
Only hits, and one row per document, leave that pipeline for the single shuffle.

A benchmark of more than ``max_broadcast`` windows is scanned in blocks of that size, so
what is broadcast is bounded whatever the inputs; the numbered rows are then written once, so
that every block sees the same numbers. Nulls and empty texts have no words and are never
hit; an item without words has no window; repeated rows are judged one by one; the caller's
columns travel as one struct and come back as they were, whatever their names; ids may be of
any type; empty tables on either side give clean results.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import cut, store, text_of

WORD = r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+"
CASED_WORD = r"[^\x00-\x2F\x3A-\x40\x5B-\x60\x7B-\x7F]+"
UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"


def normal_words(c: Column) -> Column:
    """Words after lower-casing A-Z only."""
    plain = F.octet_length(c) == F.length(c)  # ASCII texts take the fast path
    low = F.when(plain, F.lower(c)).otherwise(F.translate(c, UPPER, LOWER))
    return F.regexp_extract_all(low, F.lit(WORD), F.lit(0))


def _window_hashes(words: Column, n: Column, k: int) -> Column:
    empty = F.array().cast("array<bigint>")
    return F.when(n >= k, F.transform(F.sequence(F.lit(1), n - k + 1), lambda i: F.xxhash64(F.slice(words, i, k)))).otherwise(empty)


def benchmark_windows(benchmark: DataFrame, item: str = "item_id", text: str = "text", size: int = 10) -> DataFrame:
    """Distinct windows: ``h`` (hash), ``k`` (words), ``window`` (array), ``items`` (sorted ids as strings)."""
    words = benchmark.select(F.coalesce(F.col(item).cast("string"), F.lit("")).alias("item"), normal_words(text_of(text)).alias("w"))
    n = F.size("w")
    k = F.least(n, F.lit(size))
    starts = words.filter(n > 0).select("item", "w", k.alias("k"), F.explode(F.sequence(F.lit(1), n - k + 1)).alias("p"))
    one = starts.select("item", "k", F.slice("w", F.col("p"), F.col("k")).alias("window"))
    return one.groupBy("k", "window").agg(F.array_sort(F.collect_set("item")).alias("items")).withColumn("h", F.xxhash64("window"))


def scan(docs: DataFrame, benchmark: DataFrame, text: str = "text", item: str = "item_id", size: int = 10, max_broadcast: int = 500_000, keep: list[str] | None = None) -> DataFrame:
    """One row per input row: ``row`` (a struct of its columns, or of those in ``keep``), ``n_words``, ``hits`` (word
    position, window length; sorted) and ``items`` (ids of items with an occurring window, sorted strings)."""
    windows = cut(benchmark_windows(benchmark, item, text if text in benchmark.columns else "text", size))
    known = windows.groupBy("k").count().collect()  # at most ``size`` rows
    lengths = sorted(r["k"] for r in known) or [size]
    blocks = max(1, -(-sum(r["count"] for r in known) // max_broadcast))
    columns = list(docs.columns) if keep is None else keep
    rows = docs.select(F.struct(*[F.col(f"`{c}`") for c in columns]).alias("_row"), F.monotonically_increasing_id().alias("_r"), normal_words(text_of(f"`{text}`")).alias("_w"))
    if blocks > 1:
        rows = store(rows)
    n = F.size("_w")
    hashed = rows.select("_row", "_r", "_w", n.alias("_n"), F.concat(*[_window_hashes(F.col("_w"), n, k) for k in lengths]).alias("_h"))
    spread = hashed.select("_row", "_r", "_w", "_n", F.posexplode_outer("_h").alias("_i", "_hash"))
    # which window length an index belongs to, and where its window starts
    start, of = F.col("_i"), F.lit(lengths[-1])
    before = F.lit(0)
    cases_start, cases_k = [], []
    for k in lengths:
        here = F.greatest(F.col("_n") - k + 1, F.lit(0))
        cases_start.append((F.col("_i") < before + here, F.col("_i") - before))
        cases_k.append((F.col("_i") < before + here, F.lit(k)))
        before = before + here
    for cases, name in ((cases_start, "start"), (cases_k, "of")):
        c = None
        for cond, value in cases:
            c = F.when(cond, value) if c is None else c.when(cond, value)
        if name == "start":
            start = c
        else:
            of = c
    placed = spread.select("_row", "_r", "_w", "_n", "_i", "_hash", start.alias("_p"), of.alias("_k"))
    parts = []
    for b in range(blocks):
        some = windows.filter(F.pmod("h", F.lit(blocks)) == b) if blocks > 1 else windows
        same = (F.col("_hash") == F.col("h")) & (F.col("_k") == F.col("k")) & (F.slice("_w", F.col("_p") + 1, F.col("_k")) == F.col("window"))
        joined = placed.join(F.broadcast(some), same, "left")
        first = (F.col("_i").isNull() | (F.col("_i") == 0)) & F.lit(b == 0)
        hit = F.col("h").isNotNull()
        parts.append(
            joined.filter(hit | first).select(
                "_r", F.when(first, F.struct("_row", "_n")).alias("_d"),
                F.when(hit, F.struct(F.col("_p").alias("p"), F.col("_k").alias("k"))).alias("_hit"), F.when(hit, F.col("items")).alias("_items"),
            )
        )
    found = parts[0]
    for more in parts[1:]:
        found = found.unionByName(more)
    grouped = found.groupBy("_r").agg(
        F.first("_d", ignorenulls=True).alias("_d"), F.array_sort(F.collect_set("_hit")).alias("hits"),
        F.array_sort(F.array_distinct(F.flatten(F.collect_set("_items")))).alias("items"),
    )
    return grouped.select(F.col("_d._row").alias("row"), F.col("_d._n").cast("long").alias("n_words"), "hits", "items")


def covered_words(hits: Column) -> Column:
    """Words inside the union of sorted hits."""
    start = F.struct(F.lit(0).alias("n"), F.lit(0).alias("end"))

    def step(a: Column, x: Column) -> Column:
        end = F.greatest(a["end"], x["p"] + x["k"])
        return F.struct((a["n"] + end - F.greatest(F.least(x["p"], end), a["end"])).alias("n"), end.alias("end"))

    return F.aggregate(hits, start, step, lambda a: a["n"]).cast("long")


def clean_documents(docs: DataFrame, benchmark: DataFrame, **options) -> DataFrame:
    """The documents that no benchmark window occurs in."""
    return scan(docs, benchmark, **options).filter(F.size("hits") == 0).select(*[F.col("row").getField(c).alias(c) for c in docs.columns])


def remove_spans(docs: DataFrame, benchmark: DataFrame, text: str = "text", **options) -> DataFrame:
    """All documents; hit words are cut out of the text, separators stay."""
    found = scan(docs, benchmark, text=text, **options)
    body = F.col("row").getField(text)
    t = F.coalesce(body, F.lit(""))
    parts = found.withColumns({
        "words": F.regexp_extract_all(t, F.lit(CASED_WORD), F.lit(0)), "gaps": F.split(t, CASED_WORD),
        "hit": F.array_distinct(F.flatten(F.transform("hits", lambda x: F.sequence(x["p"], x["p"] + x["k"] - 1)))),
    })
    numbered = lambda numbers, stays: F.transform(numbers, lambda i: F.struct(i.alias("i"), F.lit(stays).alias("stays")))
    left = F.array_except(F.transform("words", lambda w, i: i), F.col("hit"))
    every = F.array_sort(F.concat(numbered(left, True), numbered(F.col("hit"), False)))
    kept = F.transform(every, lambda x: F.concat(F.when(x["stays"], F.get("words", x["i"])).otherwise(F.lit("")), F.get("gaps", x["i"] + 1)))
    cleaned = F.when(F.size("hits") > 0, F.concat(F.get("gaps", F.lit(0)), F.array_join(kept, ""))).otherwise(body)
    return parts.select(*[cleaned.alias(c) if c == text else F.col("row").getField(c).alias(c) for c in docs.columns])


def report(docs: DataFrame, benchmark: DataFrame, key: str = "doc_id", text: str = "text", **options) -> DataFrame:
    """Per document: n_words, n_hit, n_items, items_sha256, contaminated."""
    found = scan(docs, benchmark, text=text, keep=[key], **options)
    n_hit = covered_words(F.col("hits"))
    return found.select(
        F.col("row").getField(key).alias(key), "n_words", n_hit.alias("n_hit"), F.size("items").cast("long").alias("n_items"),
        F.sha2(F.array_join("items", ","), 256).alias("items_sha256"), (n_hit > 0).alias("contaminated"),
    )


ORACLE = r"""
WITH d AS (SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+') AS w FROM documents),
b AS (SELECT item_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+') AS w FROM benchmark),
s AS (SELECT DISTINCT item_id, least(len(w), 10) AS k, array_to_string(w[p : p + least(len(w), 10) - 1], ' ') AS g
      FROM (SELECT item_id, w, unnest(range(1, len(w) - least(len(w), 10) + 2)) AS p FROM b WHERE len(w) > 0)),
ks AS (SELECT DISTINCT k FROM s),
x AS (SELECT doc_id, k, p, array_to_string(w[p : p + k - 1], ' ') AS g
      FROM (SELECT doc_id, w, k, unnest(range(1, len(w) - k + 2)) AS p FROM d, ks WHERE len(w) >= k)),
h AS (SELECT x.doc_id, x.p, x.k, s.item_id FROM x JOIN s ON x.g = s.g AND x.k = s.k),
c AS (SELECT doc_id, count(DISTINCT q) AS n_hit FROM (SELECT doc_id, unnest(range(p, p + k)) AS q FROM h) GROUP BY 1),
i AS (SELECT doc_id, count(*) AS n_items, string_agg(CAST(item_id AS VARCHAR), ',' ORDER BY CAST(item_id AS VARCHAR)) AS ids FROM (SELECT DISTINCT doc_id, item_id FROM h) GROUP BY 1)
SELECT d.doc_id, CAST(len(d.w) AS BIGINT) AS n_words, CAST(coalesce(c.n_hit, 0) AS BIGINT) AS n_hit, CAST(coalesce(i.n_items, 0) AS BIGINT) AS n_items,
       sha256(coalesce(i.ids, '')) AS items_sha256, coalesce(c.n_hit, 0) > 0 AS contaminated
FROM d LEFT JOIN c USING (doc_id) LEFT JOIN i USING (doc_id)
"""
