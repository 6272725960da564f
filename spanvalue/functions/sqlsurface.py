"""The SQL surface: scalar and table functions, and a recogniser for combined queries."""

from __future__ import annotations

import re
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..plans.query import CombinedQuery

FUNCTIONS = (
    "CREATE OR REPLACE TEMPORARY FUNCTION span_overlaps(a BIGINT, b BIGINT, c BIGINT, d BIGINT) RETURNS BOOLEAN RETURN a <= d AND b >= c",
    "CREATE OR REPLACE TEMPORARY FUNCTION span_fork(a BIGINT, b BIGINT) RETURNS BIGINT RETURN b & shiftleft(-1L, length(bin((a - 1) ^ b)) - 1)",
    "CREATE OR REPLACE TEMPORARY FUNCTION span_zorder(x BIGINT, y BIGINT) RETURNS BIGINT RETURN 2 * CAST(conv(bin(x), 4, 10) AS BIGINT) + CAST(conv(bin(y), 4, 10) AS BIGINT)",
    "CREATE OR REPLACE TEMPORARY FUNCTION span_path(p BIGINT, h INT) RETURNS TABLE(node BIGINT) RETURN SELECT n FROM (SELECT explode(transform(sequence(0, h - 1), k -> shiftleft(shiftright(p, k + 1), k + 1) | shiftleft(1L, k))) AS n) WHERE (n & -n) >= (p & -p)",
    "CREATE OR REPLACE TEMPORARY FUNCTION span_left(p BIGINT, h INT) RETURNS TABLE(node BIGINT) RETURN SELECT node FROM span_path(p, h) WHERE node < p",
    "CREATE OR REPLACE TEMPORARY FUNCTION span_right(p BIGINT, h INT) RETURNS TABLE(node BIGINT) RETURN SELECT node FROM span_path(p, h) WHERE node > p",
)


def install(spark: SparkSession) -> None:
    """Create the temporary functions; Spark inlines their bodies into plans."""
    for f in FUNCTIONS:
        spark.sql(f)


_SHAPE = re.compile(r"^\s*select\s+(?P<columns>[\w\s,*]+?)\s+from\s+(?P<table>\w+)\s+where\s+(?P<value>\w+)\s+between\s+(?P<v1>\d+)\s+and\s+(?P<v2>\d+)\s+and\s+\(\s*(?P<lo>\w+)\s*,\s*(?P<hi>\w+)\s*\)\s+overlaps\s+\(\s*(?P<a>\d+)\s*,\s*(?P<b>\d+)\s*\)\s*;?\s*$", re.IGNORECASE)


def parse(text: str) -> tuple[str, list[str], CombinedQuery] | None:
    """(table, columns, query) of a value-between-and-overlaps statement, else None."""
    m = _SHAPE.match(text)
    if m is None:
        return None
    return m["table"], [c.strip() for c in m["columns"].split(",")], CombinedQuery(int(m["a"]), int(m["b"]), int(m["v1"]), int(m["v2"]))


def combined_search(spark: SparkSession, text: str, tables: dict[str, tuple[DataFrame, int]]) -> DataFrame:
    """Plan a recognised statement through the search, and leave any other to Spark.

    ``tables``: name to (relation with id, lo, hi, value, node; height).
    """
    from ..operators.search import in_memory, planned

    found = parse(text)
    if found is None or found[0] not in tables:
        return spark.sql(text)
    rel, height = tables[found[0]]
    ids = planned(in_memory(rel, height, ("nvb",)), found[2])
    return ids if found[1] == ["id"] else rel.join(ids, "id", "left_semi").select(*found[1])


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    from ..sources.datasets import relation

    return combined_search(spark, "SELECT id FROM ship WHERE value BETWEEN 5000000 AND 6000000 AND (lo, hi) OVERLAPS (1000, 1031)", {"ship": (relation(spark, sf_dir, "ship"), 12)})


def _left_right(spark: SparkSession, sf_dir: str) -> DataFrame:
    install(spark)
    return spark.sql("SELECT p, side, node FROM (SELECT p, 'left' AS side, l.node FROM VALUES (11L), (13L), (3L), (6L) AS q(p), LATERAL span_left(q.p, 5) AS l UNION ALL SELECT p, 'right', r.node FROM VALUES (11L), (13L), (3L), (6L) AS q(p), LATERAL span_right(q.p, 5) AS r)")


def _overlaps(spark: SparkSession, sf_dir: str) -> DataFrame:
    from ..sources.datasets import relation

    install(spark)
    relation(spark, sf_dir, "ship").createOrReplaceTempView("span_ship")
    return spark.sql("SELECT id FROM span_ship WHERE span_overlaps(lo, hi, 1000, 1031) AND value BETWEEN 5000000 AND 6000000")


def _fork(spark: SparkSession, sf_dir: str) -> DataFrame:
    from ..sources.datasets import relation

    install(spark)
    relation(spark, sf_dir, "ship").createOrReplaceTempView("span_ship")
    return spark.sql("SELECT id, span_fork(lo, hi) AS node FROM span_ship")


def _zorder(spark: SparkSession, sf_dir: str) -> DataFrame:
    from ..sources.datasets import relation

    install(spark)
    relation(spark, sf_dir, "uniform").createOrReplaceTempView("span_uniform")
    return spark.sql("SELECT id, span_zorder(value, lo) AS key FROM span_uniform")


def _ddl_table(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A table of contracts (orders) with a period column, created, filled and read in SQL; its files stay where its rows are read from."""
    from ..plans.shared import new_path
    from ..sources.datasets import relation

    path = new_path(spark, "table")
    relation(spark, sf_dir, "life").createOrReplaceTempView("span_contract_rows")
    spark.sql("DROP TABLE IF EXISTS span_contract_table")
    spark.sql(f"CREATE TABLE span_contract_table (id STRING, budget DECIMAL(10, 2), period STRUCT<lo: BIGINT, hi: BIGINT>) USING parquet LOCATION '{path}'")
    spark.sql("INSERT INTO span_contract_table SELECT id, CAST(value AS DECIMAL(10, 2)), named_struct('lo', lo, 'hi', hi) FROM span_contract_rows")
    return spark.sql("SELECT id, CAST(budget AS DOUBLE) AS budget, period.lo AS lo, period.hi AS hi FROM span_contract_table WHERE budget BETWEEN 30000000 AND 40000000 AND period.lo <= 2312 AND period.hi >= 2300")


def _ddl(spark: SparkSession, sf_dir: str) -> DataFrame:
    from ..sources.datasets import relation

    relation(spark, sf_dir, "life").select("id", F.col("value").cast("decimal(10,2)").alias("budget"), F.struct("lo", "hi").alias("period")).createOrReplaceTempView("span_contracts")
    return spark.sql("SELECT id, CAST(budget AS DOUBLE) AS budget, period.lo AS lo, period.hi AS hi FROM span_contracts WHERE budget BETWEEN 30000000 AND 40000000 AND period.lo <= 2312 AND period.hi >= 2300")


def queries() -> dict[str, tuple[Callable, str | None]]:
    from ..operators.workloads import _z, fork_sql, path_sql
    from ..sources.datasets import relation_sql

    ps = "(VALUES (11::BIGINT), (13), (3), (6)) q(p)"
    return {
        "sqlfn_left_right": (_left_right, f"SELECT p, CASE WHEN n < p THEN 'left' ELSE 'right' END AS side, n AS node FROM (SELECT p, unnest({path_sql('p', 5)}) AS n FROM {ps}) x WHERE n <> p"),
        "sqlfn_overlaps": (_overlaps, f"SELECT id FROM ({relation_sql('ship')}) r WHERE lo <= 1031 AND hi >= 1000 AND value BETWEEN 5000000 AND 6000000"),
        "sqlfn_fork": (_fork, f"SELECT id, {fork_sql('lo', 'hi', 12)} AS node FROM ({relation_sql('ship')}) r"),
        "sqlfn_zorder": (_zorder, f"SELECT id, {_z('value', 'lo')} AS key FROM ({relation_sql('uniform')}) r"),
        "ddl_table": (_ddl_table, f"SELECT id, CAST(value AS DOUBLE) AS budget, lo, hi FROM ({relation_sql('life')}) c WHERE value BETWEEN 30000000 AND 40000000 AND lo <= 2312 AND hi >= 2300"),
        "ddl_view": (_ddl, f"SELECT id, CAST(value AS DOUBLE) AS budget, lo, hi FROM ({relation_sql('life')}) c WHERE value BETWEEN 30000000 AND 40000000 AND lo <= 2312 AND hi >= 2300"),
    }
