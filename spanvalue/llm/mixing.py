"""Mixing sources to target weights by hierarchical budgeting.

The token budget flows down a tree of domain, language and source. At every node it is
shared among the children by weight; a child that cannot use its share (its tokens times
the allowed epochs) is filled, and what it leaves goes to its siblings before anything goes
back up. All shares are integer arithmetic, so a rerun gives the same mixture. Each leaf
then takes whole seeded epochs, and of the next epoch's seeded order the longest prefix that fits.

The prefix is found without sorting a leaf in one task: an epoch's order is cut into 16
buckets by hash, bucket sums show in which bucket the prefix ends, that one is cut in turn,
and only a bucket of the last of DIGITS hexadecimal digits is ordered. Sums are partially
aggregated, so a source with a third of all rows is no hot key.

Rows that repeat an id share their place in the order and are taken or left together. Null
domains, languages, sources and ids are values like others; null texts have no tokens and
are taken with the prefix around them; extra columns are passed on; an empty table gives
an empty result.
"""

from __future__ import annotations

from collections.abc import Mapping
from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import cut, spaced_words, text_of

LEVELS = ("domain", "lang", "source")
#: Digits of the hashed order by which the end of a prefix is found: a leaf has 16 buckets at each step, and a bucket at the last holds one in 65,536 of its rows.
DIGITS = (1, 2, 3, 4)
#: Leaves up to which the table of shares is broadcast.
MAX_BROADCAST_LEAVES = 500_000


@dataclass(frozen=True)
class Mixture:
    """Weights by level and name (1 where none is given), the budget as a share of all tokens, epochs, seed."""

    weights: Mapping[str, Mapping[str, int]] = field(default_factory=dict)
    share: tuple[int, int] = (2, 5)
    max_epochs: int = 2
    seed: int = 17

    def weight(self, level: str) -> Column:
        c: Column = F.lit(1)
        for name, w in self.weights.get(level, {}).items():
            c = F.when(F.col(level) == name, F.lit(w)).otherwise(c)
        return c.cast("long")


def domain_of(source: str = "source") -> Column:
    """Default domain of a source: by the number in its name, in three domains."""
    number = F.regexp_extract(F.coalesce(F.col(source), F.lit("")), "[0-9]+", 0)
    return F.concat(F.lit("domain"), F.when(number == "", F.lit(0)).otherwise(F.try_to_number(number, F.lit("999999999")) % 3).cast("int").cast("string"))


def leaf_tokens(docs: DataFrame, key: str = "doc_id", text: str = "text", domain: Column | None = None) -> DataFrame:
    """Narrow rows: id, domain, lang, source, n_tokens."""
    return docs.select(
        F.col(key).alias("id"), (domain_of() if domain is None else domain).alias("domain"), F.col("lang"), F.col("source"), F.size(spaced_words(text_of(text))).cast("long").alias("n_tokens"),
    )


def _share(children: DataFrame, parents: list[str], child: str) -> DataFrame:
    """Adds ``given`` to rows (parents, child, w, cap, given_above): the parent's budget filled up by weight."""
    order = Window.partitionBy(*parents).orderBy(F.when(F.col("w") > 0, F.col("cap").cast("double") / F.col("w")).asc_nulls_last(), F.col(child).asc_nulls_first())
    rest, all_of = order.rowsBetween(Window.currentRow, Window.unboundedFollowing), Window.partitionBy(*parents)
    ahead = order.rowsBetween(Window.unboundedPreceding, -1)
    sums = children.withColumns({"w_rest": F.sum("w").over(rest), "c_ahead": F.coalesce(F.sum("cap").over(ahead), F.lit(0))})
    full = sums.withColumn("full", (F.col("w") > 0) & (F.col("cap") * F.col("w_rest") <= (F.col("given_above") - F.col("c_ahead")) * F.col("w")))
    left = full.withColumns({
        "spent": F.coalesce(F.sum(F.when(F.col("full"), F.col("cap"))).over(all_of), F.lit(0)), "w_open": F.coalesce(F.sum(F.when(~F.col("full"), F.col("w"))).over(all_of), F.lit(0)),
    })
    given = F.when(F.col("full"), F.col("cap")).when(F.col("w_open") > 0, F.expr("(given_above - spent) * w div greatest(w_open, 1)")).otherwise(F.lit(0))
    return left.withColumn("given", given.cast("long")).drop("w_rest", "c_ahead", "full", "spent", "w_open")


def shares(narrow: DataFrame, mixture: Mixture) -> DataFrame:
    """Per leaf: domain, lang, source, tokens, given, epochs (whole ones) and part (tokens of the next)."""
    leaves = cut(narrow.groupBy(*LEVELS).agg(F.sum("n_tokens").alias("tokens")))
    share, of = mixture.share
    total = leaves.agg((F.sum("tokens") * share).alias("t")).select(F.coalesce(F.expr(f"t div {of}"), F.lit(0)).cast("long").alias("given_above"))
    above = total.withColumn("all", F.lit(0))
    parents: list[str] = ["all"]
    capped = leaves.withColumn("all", F.lit(0)).withColumn("cap", F.col("tokens") * mixture.max_epochs)
    for level in LEVELS:
        children = capped.groupBy(*parents, level).agg(F.sum("cap").alias("cap")).withColumn("w", mixture.weight(level))
        same = None
        for p in parents:
            c = F.col(f"c.{p}").eqNullSafe(F.col(f"p.{p}"))
            same = c if same is None else same & c
        joined = children.alias("c").join(above.alias("p"), same).select("c.*", "p.given_above")
        above = _share(joined, parents, level).select(*parents, level, F.col("given").alias("given_above"))
        parents = [*parents, level]
    same = None
    for p in LEVELS:
        c = F.col(f"l.{p}").eqNullSafe(F.col(f"a.{p}"))
        same = c if same is None else same & c
    leaf = leaves.alias("l").join(above.alias("a"), same).select("l.*", F.col("a.given_above").alias("given"))
    whole = F.when(F.col("tokens") > 0, F.expr("given div greatest(tokens, 1)")).otherwise(F.lit(0))
    return leaf.withColumn("epochs", whole.cast("long")).withColumn("part", F.col("given") - F.col("epochs") * F.col("tokens"))


def _order(seed: int, key: str) -> Column:
    """Place of a row in its leaf's next epoch."""
    return F.md5(F.concat_ws(":", F.lit(str(seed)), F.col("epochs").cast("string"), F.coalesce(F.col(key).cast("string"), F.lit(""))).cast("binary"))


def _with_leaf(rows: DataFrame, leaf: DataFrame, small: bool) -> DataFrame:
    same = None
    for p in LEVELS:
        c = F.col(f"r.{p}").eqNullSafe(F.col(f"f.{p}"))
        same = c if same is None else same & c
    side = F.broadcast(leaf.alias("f")) if small else leaf.alias("f")
    return rows.alias("r").join(side, same).select("r.*", *[F.col(f"f.{c}") for c in leaf.columns if c not in LEVELS])


def _edges(rows: DataFrame, leaf: DataFrame, small: bool, digits: int) -> DataFrame:
    """Per leaf whose next epoch does not fit whole: its row of ``leaf`` with ``edge`` and ``before`` moved on to the bucket
    of ``digits`` hexadecimal digits in which its prefix ends. Only rows in the edge so far are counted."""
    met = _with_leaf(rows, leaf, small).filter(F.col("place").startswith(F.col("edge")))
    sums = met.groupBy(*LEVELS, "part", "before", F.substring("place", 1, digits).alias("bucket")).agg(F.sum("n_tokens").alias("n"))
    upto = Window.partitionBy(*LEVELS).orderBy("bucket").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    ends = sums.withColumn("upto", F.col("before") + F.sum("n").over(upto)).filter(F.col("upto") > F.col("part"))
    first = ends.groupBy(*LEVELS, "part").agg(F.min(F.struct("bucket", "upto", "n")).alias("m"))
    return cut(first.select(*LEVELS, "part", F.col("m.bucket").alias("edge"), (F.col("m.upto") - F.col("m.n")).alias("before")))


def plan(narrow: DataFrame, mixture: Mixture) -> DataFrame:
    """Per leaf: domain, lang, source, epochs and ``last``, the last place of the prefix (empty: none of it)."""
    leaf = cut(shares(narrow, mixture))
    small = leaf.count() <= MAX_BROADCAST_LEAVES
    rows = _with_leaf(narrow, leaf.select(*LEVELS, "epochs"), small).withColumn("place", _order(mixture.seed, "id")).drop("epochs")
    edge = leaf.select(*LEVELS, "part", F.lit("").alias("edge"), F.lit(0).cast("long").alias("before"))
    for digits in DIGITS:
        edge = _edges(rows, edge, small, digits)
    inner = _with_leaf(rows, edge, small).filter(F.col("place").startswith(F.col("edge")))
    peers = inner.groupBy(*LEVELS, "part", "before", "place").agg(F.sum("n_tokens").alias("n"))
    run = F.sum("n").over(Window.partitionBy(*LEVELS).orderBy("place").rowsBetween(Window.unboundedPreceding, Window.currentRow))
    fits = peers.withColumn("run", run + F.col("before")).filter(F.col("run") <= F.col("part")).groupBy(*LEVELS).agg(F.max("place").alias("last"))
    same = lambda x, y: F.col(f"{x}.domain").eqNullSafe(F.col(f"{y}.domain")) & F.col(f"{x}.lang").eqNullSafe(F.col(f"{y}.lang")) & F.col(f"{x}.source").eqNullSafe(F.col(f"{y}.source"))
    made = leaf.alias("l").join(edge.alias("e"), same("l", "e"), "left").join(fits.alias("x"), same("l", "x"), "left")
    # no edge: the whole next epoch fits; an edge of which nothing fits: all places before its bucket
    last = F.coalesce(F.col("x.last"), F.col("e.edge"), F.lit("~"))
    return cut(made.select(*[F.col(f"l.{c}") for c in LEVELS], "l.epochs", last.alias("last")))


def copies(rows: DataFrame, leaves: DataFrame, mixture: Mixture, key: str) -> DataFrame:
    """``rows`` (with the leaf columns) plus ``copies``: how often each is taken."""
    small = leaves.count() <= MAX_BROADCAST_LEAVES
    found = _with_leaf(rows, leaves, small)
    return found.withColumn("copies", F.col("epochs") + (_order(mixture.seed, key) <= F.col("last")).cast("long")).drop("epochs", "last")


def select(docs: DataFrame, mixture: Mixture, key: str = "doc_id", text: str = "text", domain: Column | None = None) -> DataFrame:
    """The rows of the mixture, each as often as it is taken, with the columns of ``docs``."""
    leaves = plan(cut(leaf_tokens(docs, key, text, domain)), mixture)
    wide = docs.select(F.struct(*[F.col(f"`{c}`") for c in docs.columns]).alias("_row"), F.col(key).alias("_key"), (domain_of() if domain is None else domain).alias("domain"), "lang", "source")
    taken = copies(wide, leaves, mixture, "_key").filter("copies > 0")
    repeated = taken.select("_row", F.explode(F.sequence(F.lit(1).cast("long"), F.col("copies"))))
    return repeated.select("_row.*")


def report(docs: DataFrame, mixture: Mixture, key: str = "doc_id", text: str = "text") -> DataFrame:
    """The taken documents: key, domain, lang, source, n_tokens, copies."""
    narrow = cut(leaf_tokens(docs, key, text))
    return copies(narrow, plan(narrow, mixture), mixture, "id").filter("copies > 0").withColumnRenamed("id", key)


#: The mixture of the registered query.
DEFAULT = Mixture({"domain": {"domain0": 5, "domain1": 3, "domain2": 2}, "lang": {"en": 4, "de": 2, "fr": 2, "es": 2}, "source": {"src0": 3, "src1": 2}})


def _level_sql(name: str, parents: str, child: str, weight: str, above: str) -> str:
    """SQL that shares a parent's budget among children."""
    return f"""
{name}_a AS (SELECT c.*, p.given AS b, {weight} AS w FROM (SELECT {parents}, {child}, sum(tokens * 2)::BIGINT AS cap FROM leaf GROUP BY ALL) c JOIN {above} p USING ({parents})),
{name}_b AS (SELECT *, sum(w) OVER (o ROWS BETWEEN CURRENT ROW AND UNBOUNDED FOLLOWING) AS wr, coalesce(sum(cap) OVER (o ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS ca
  FROM {name}_a WINDOW o AS (PARTITION BY {parents} ORDER BY cap::DOUBLE / w, {child})),
{name}_c AS (SELECT *, cap * wr <= (b - ca) * w AS f FROM {name}_b),
{name}_d AS (SELECT *, coalesce(sum(CASE WHEN f THEN cap END) OVER q, 0) AS sp, coalesce(sum(CASE WHEN NOT f THEN w END) OVER q, 0) AS wo FROM {name}_c WINDOW q AS (PARTITION BY {parents})),
{name} AS (SELECT {parents}, {child}, CASE WHEN f THEN cap ELSE ((b - sp) * w) // greatest(wo, 1) END AS given FROM {name}_d)"""


ORACLE = f"""
WITH n AS (SELECT doc_id, 'domain' || (CAST(regexp_extract(source, '[0-9]+') AS INTEGER) % 3) AS domain, lang, source, len(regexp_extract_all(coalesce(text, ''), '[^\\x20\\x09-\\x0D]+'))::BIGINT AS n_tokens FROM documents),
leaf AS (SELECT 0 AS al, domain, lang, source, sum(n_tokens)::BIGINT AS tokens FROM n GROUP BY ALL),
top AS (SELECT 0 AS al, (sum(tokens) * 2 // 5)::BIGINT AS given FROM leaf),
{_level_sql("d1", "al", "domain", "CASE domain WHEN 'domain0' THEN 5 WHEN 'domain1' THEN 3 WHEN 'domain2' THEN 2 ELSE 1 END", "top")},
{_level_sql("d2", "al, domain", "lang", "CASE lang WHEN 'en' THEN 4 WHEN 'de' THEN 2 WHEN 'fr' THEN 2 WHEN 'es' THEN 2 ELSE 1 END", "d1")},
{_level_sql("d3", "al, domain, lang", "source", "CASE source WHEN 'src0' THEN 3 WHEN 'src1' THEN 2 ELSE 1 END", "d2")},
e AS (SELECT domain, lang, source, CASE WHEN tokens > 0 THEN given // tokens ELSE 0 END AS epochs, given - CASE WHEN tokens > 0 THEN given // tokens ELSE 0 END * tokens AS part FROM leaf JOIN d3 USING (domain, lang, source)),
p AS (SELECT n.*, e.epochs, e.part, sum(n_tokens) OVER (PARTITION BY domain, lang, source ORDER BY md5('17:' || CAST(e.epochs AS BIGINT) || ':' || doc_id)) AS run FROM n JOIN e USING (domain, lang, source))
SELECT doc_id, domain, lang, source, n_tokens, CAST(epochs + CASE WHEN run <= part THEN 1 ELSE 0 END AS BIGINT) AS copies FROM p WHERE epochs + CASE WHEN run <= part THEN 1 ELSE 0 END > 0
"""
