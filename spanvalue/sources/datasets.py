"""Span relations on the given tables, for Spark, and as SQL for the oracle.

Common schema: id, lo, hi (null: open), hi_kind, value. One text serves both engines; the
few functions that differ are filled in by dialect.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..plans.backbone import fork_node

TOP = 33554431  # the largest bound of the uniform relation, 2**25 - 1

# The five sample contracts (number, budget, start, end), height 5.
CONTRACTS = (("C1", 2, 1, 5), ("C2", 5, 2, 9), ("C3", 10, 8, 17), ("C4", 6, 14, 19), ("C5", 8, 21, 26))

_DAY = {"spark": "CAST(datediff({x}, DATE'1994-12-31') AS BIGINT)", "duckdb": "date_diff('day', DATE '1994-12-31', CAST({x} AS DATE))"}
_SECOND = {
    "spark": "(CAST(datediff({x}, DATE'2024-01-01') AS BIGINT) * 86400 + hour({x}) * 3600 + minute({x}) * 60 + second({x}))",
    "duckdb": "date_diff('second', TIMESTAMP '2024-01-01', date_trunc('second', {x}))",
}
_DIV = {"spark": "({x} div {y})", "duckdb": "({x} // {y})"}
_ID = "concat_ws('-', CAST(l_orderkey AS VARCHAR(20)), CAST(l_linenumber AS VARCHAR(20)), CAST(l_partkey AS VARCHAR(20)), CAST(l_suppkey AS VARCHAR(20)))"


def _ship(value: str, d: str) -> str:
    day = _DAY[d].format(x="l_shipdate")
    return f"SELECT {_ID} AS id, {day} AS lo, {day} + CAST(l_quantity AS BIGINT) - 1 AS hi, 'fixed' AS hi_kind, {value} AS value FROM lineitem"


def _uniform(length: int, d: str) -> str:
    lo = f"1 + (l_orderkey * 2654435761 + l_linenumber * 40503 + l_partkey * 69069) % {TOP}"
    size = f"(l_orderkey * 1103515245 + l_suppkey * 12345 + l_linenumber * 7919) % {length}"
    value = f"1 + (l_partkey * 1664525 + l_suppkey * 22695477 + l_orderkey * 16807 + CAST(l_linenumber AS BIGINT) * 1013904223) % {TOP}"
    return f"SELECT id, lo, least(lo + size, CAST({TOP} AS BIGINT)) AS hi, 'fixed' AS hi_kind, value FROM (SELECT {_ID} AS id, {lo} AS lo, {size} AS size, {value} AS value FROM lineitem) u"


def _life(open_ended: bool, d: str) -> str:
    o, s = _DAY[d].format(x="o_orderdate"), _DAY[d].format(x="l_shipdate")
    hi, kind = f"greatest(max({o}), max({s}))", "'fixed'"
    if open_ended:
        hi, kind = f"CASE WHEN o_orderstatus = 'O' THEN NULL ELSE {hi} END", "CASE WHEN o_orderstatus = 'O' THEN 'infinity' ELSE 'fixed' END"
    return f"SELECT CAST(o_orderkey AS VARCHAR(20)) AS id, least(min({o}), min({s})) AS lo, {hi} AS hi, {kind} AS hi_kind, CAST(round(max(o_totalprice) * 100) AS BIGINT) AS value FROM orders JOIN lineitem ON o_orderkey = l_orderkey GROUP BY o_orderkey, o_orderstatus"


def _presence(d: str) -> str:
    lo, nxt = _SECOND[d].format(x="ts"), _SECOND[d].format(x="nxt")
    return (
        f"SELECT CAST(event_id AS VARCHAR(20)) AS id, 1 + {lo} AS lo, 1 + {nxt} AS hi, CASE WHEN nxt IS NULL THEN 'now' ELSE 'fixed' END AS hi_kind, CAST(round(value * 100) AS BIGINT) + 1 AS value "
        "FROM (SELECT event_id, ts, value, lead(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS nxt FROM events) p"
    )


def _slice(value: str, d: str) -> str:
    return f"SELECT CAST(doc_id AS VARCHAR(20)) AS id, 1 + upto - n_chars AS lo, upto AS hi, 'fixed' AS hi_kind, {value} AS value FROM (SELECT *, CAST(sum(n_chars) OVER (ORDER BY doc_id) AS BIGINT) AS upto FROM documents) t WHERE n_chars > 0"


def _tolerance(d: str) -> str:
    tenth = _DIV[d].format(x="n_chars", y="10")
    return f"SELECT CAST(documents.doc_id AS VARCHAR(20)) AS id, n_chars - {tenth} AS lo, n_chars + {tenth} AS hi, 'fixed' AS hi_kind, CAST(quality AS BIGINT) AS value FROM documents JOIN labels ON documents.doc_id = labels.doc_id WHERE n_chars > 0"


def _price(d: str) -> str:
    c = "CAST(round(p_retailprice * 10) AS BIGINT)"
    return f"SELECT CAST(p_partkey AS VARCHAR(20)) AS id, {c} - p_size AS lo, {c} + p_size AS hi, 'fixed' AS hi_kind, p_brand AS value FROM part"


def _dialog(d: str) -> str:
    return "SELECT CAST(conv_id AS VARCHAR(20)) AS id, 1 + min(turn) AS lo, 1 + max(turn) AS hi, 'fixed' AS hi_kind, CAST(count(*) AS BIGINT) AS value FROM conversations GROUP BY conv_id"


#: name: (text by dialect, tables it reads, height)
RELATIONS = {
    "ship": (lambda d: _ship("CAST(round(l_extendedprice * 100) AS BIGINT)", d), ("lineitem",), 12),
    "ship_part": (lambda d: _ship("l_partkey + 1", d), ("lineitem",), 12),
    "ship_supp": (lambda d: _ship("l_suppkey + 1", d), ("lineitem",), 12),
    "ship_signed": (lambda d: _ship("CAST(round(l_extendedprice * 100) AS BIGINT) - 5000000", d), ("lineitem",), 12),
    "ship_wide": (lambda d: _ship("(CAST(round(l_extendedprice * 100) AS BIGINT) - 5000000) * 1000", d), ("lineitem",), 12),
    "uniform": (lambda d: _uniform(1 << 17, d), ("lineitem",), 25),
    "uniform_short": (lambda d: _uniform(1 << 12, d), ("lineitem",), 25),
    "uniform_long": (lambda d: _uniform(1 << 22, d), ("lineitem",), 25),
    "life": (lambda d: _life(False, d), ("orders", "lineitem"), 12),
    "life_open": (lambda d: _life(True, d), ("orders", "lineitem"), 12),
    "presence": (_presence, ("events",), 22),
    "slice": (lambda d: _slice("lang", d), ("documents",), 25),
    "slice_source": (lambda d: _slice("source", d), ("documents",), 25),
    "slice_size": (lambda d: _slice("n_chars", d), ("documents",), 25),
    "tolerance": (_tolerance, ("documents", "labels"), 16),
    "tolerance_price": (_price, ("part",), 16),
    "dialog": (_dialog, ("conversations",), 4),
}


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def relation_sql(name: str) -> str:
    """The relation as DuckDB SQL."""
    return RELATIONS[name][0]("duckdb")


def relation(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """The relation, with its fork node (null for open ends)."""
    if name == "slice" or name.startswith("slice_"):
        return _placed_slices(spark, sf_dir, name).withColumn("node", fork_node(F.col("lo"), F.col("hi")))
    text, tables, _ = RELATIONS[name]
    frames = {t: table(spark, sf_dir, t) for t in tables}
    sql = text("spark")
    for t in tables:
        sql = sql.replace(f"FROM {t}", f"FROM {{{t}}}", 1) if f"FROM {t}" in sql else sql.replace(f"JOIN {t}", f"JOIN {{{t}}}", 1)
    sql = "".join(sql)
    for t in tables:  # a table reference in braces needs its name back as alias
        sql = sql.replace(f"{{{t}}}", f"{{{t}}} AS {t}")
    return spark.sql(sql, **frames).withColumn("node", fork_node(F.col("lo"), F.col("hi")))


def _placed_slices(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """Running offsets in id order without one task for all rows: sums by id block, then within blocks."""
    from pyspark.sql import Window

    value = {"slice": "lang", "slice_source": "source", "slice_size": "n_chars"}[name]
    docs = table(spark, sf_dir, "documents").select("doc_id", "n_chars", F.col(value).alias("value"), F.shiftright("doc_id", 12).alias("block"))
    sums = docs.groupBy("block").agg(F.sum("n_chars").alias("n"))
    before = sums.select("block", (F.sum("n").over(Window.orderBy("block")) - F.col("n")).alias("before"))
    inside = F.sum("n_chars").over(Window.partitionBy("block").orderBy("doc_id"))
    placed = docs.join(F.broadcast(before), "block").withColumn("upto", inside + F.col("before"))
    return placed.filter("n_chars > 0").select(F.col("doc_id").cast("string").alias("id"), (1 + F.col("upto") - F.col("n_chars")).alias("lo"), F.col("upto").alias("hi"), F.lit("fixed").alias("hi_kind"), "value")


def contracts(spark: SparkSession) -> DataFrame:
    """The five sample contracts."""
    rows = spark.createDataFrame(CONTRACTS, "id string, value long, lo long, hi long").withColumn("hi_kind", F.lit("fixed"))
    return rows.withColumn("node", fork_node(F.col("lo"), F.col("hi")))
