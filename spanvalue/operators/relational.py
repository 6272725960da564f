"""Relational operators and functions around the searches, as one SQL text for both engines.

Where the dialects differ, a second text serves the oracle.
"""

from __future__ import annotations

from collections.abc import Callable

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..sources.datasets import relation, relation_sql, table
from . import batch

TABLES = ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events", "documents", "embeddings", "pages", "benchmark", "labels", "conversations")
_SHIP, _LIFE, _PRES = "@ship", "@life", "@presence"


def run_sql(text: str) -> Callable[[SparkSession, str], DataFrame]:
    """Run a text whose ``@name`` are relations and whose ``#name`` are tables."""

    def query(spark: SparkSession, sf_dir: str) -> DataFrame:
        sql, frames = text, {}
        for n in ("ship_supp", "ship", "life", "presence"):
            if f"@{n}" in sql:
                sql, frames[n] = sql.replace(f"@{n}", f"{{{n}}}"), relation(spark, sf_dir, n)
        for t in TABLES:
            if f"#{t}" in sql:
                sql, frames[t] = sql.replace(f"#{t}", f"{{{t}}}"), table(spark, sf_dir, t)
        return spark.sql(sql, **frames)

    return query


def oracle(text: str) -> str:
    for n in ("ship_supp", "ship", "life", "presence"):
        text = text.replace(f"@{n}", f"({relation_sql(n)})")
    return text.replace("#", "")


#: name: one text, or (Spark, DuckDB).
TEXTS: dict[str, str | tuple[str, str]] = {
    "project_filter": "SELECT id, lo, hi, hi - lo AS len FROM @ship t WHERE value BETWEEN 5000000 AND 6000000 AND lo <= 1031 AND hi >= 1000",
    "combined_sql": "SELECT id FROM @ship t WHERE value BETWEEN 5000000 AND 6000000 AND lo <= 1000 AND hi >= 1000",
    "in_list": "SELECT id, lo FROM @ship_supp t WHERE value IN (3, 7, 11) AND lo IN (1000, 1001, 1002)",
    "like_filter": "SELECT p_partkey, p_brand FROM #part t WHERE p_brand LIKE '%1_'",
    "null_semantics": "SELECT id, coalesce(hi, -1) AS hi, hi IS NULL AS is_open FROM @presence t WHERE NOT (hi < 2000000) OR hi IS NULL",
    "case_bucket": "SELECT CASE WHEN hi - lo < 10 THEN 'short' WHEN hi - lo < 30 THEN 'middle' ELSE 'long' END AS b, count(*) AS n FROM @ship t GROUP BY 1",
    "join_left_outer": "SELECT o_orderkey, count(l_orderkey) AS n FROM #orders o LEFT JOIN #lineitem l ON o_orderkey = l_orderkey GROUP BY o_orderkey",
    "join_right_outer": "SELECT o_orderkey, l_linenumber FROM #lineitem l RIGHT JOIN #orders o ON o_orderkey = l_orderkey",
    "join_full_outer": "SELECT coalesce(a.d, b.d) AS d, a.n AS n_lo, b.n AS n_hi FROM (SELECT lo AS d, count(*) AS n FROM @ship x GROUP BY lo) a FULL OUTER JOIN (SELECT hi AS d, count(*) AS n FROM @ship y GROUP BY hi) b ON a.d = b.d",
    "join_semi": ("SELECT o_orderkey FROM #orders o LEFT SEMI JOIN #lineitem l ON o_orderkey = l_orderkey AND l_quantity > 40", "SELECT o_orderkey FROM orders o SEMI JOIN lineitem l ON o_orderkey = l_orderkey AND l_quantity > 40"),
    "join_anti": ("SELECT o_orderkey FROM #orders o LEFT ANTI JOIN #lineitem l ON o_orderkey = l_orderkey", "SELECT o_orderkey FROM orders o ANTI JOIN lineitem l ON o_orderkey = l_orderkey"),
    "cross_join": "SELECT r_name, n_name FROM #region a CROSS JOIN #nation b",
    "join_range": "SELECT w.w, count(*) AS n FROM (SELECT n_nationkey AS w, n_nationkey * 100 + 1 AS a, n_nationkey * 100 + 30 AS b FROM #nation x) w JOIN @ship s ON s.lo BETWEEN w.a AND w.b GROUP BY w.w",
    "agg_basic": "SELECT l_returnflag, count(*) AS n, min(l_quantity) AS a, max(l_quantity) AS b, round(avg(l_quantity), 4) AS m, CAST(sum(l_quantity) AS BIGINT) AS s FROM #lineitem l GROUP BY l_returnflag",
    "agg_distinct": "SELECT value, count(DISTINCT lo) AS n FROM @ship_supp t GROUP BY value",
    "agg_percentile": ("SELECT value, percentile(hi - lo, 0.5) AS p FROM @ship_supp t GROUP BY value", "SELECT value, quantile_cont(hi - lo, 0.5) AS p FROM @ship_supp t GROUP BY value"),
    "agg_collect": ("SELECT o_custkey, concat_ws(',', array_sort(collect_list(CAST(o_orderkey AS STRING)))) AS ks FROM #orders o GROUP BY o_custkey", "SELECT o_custkey, string_agg(CAST(o_orderkey AS VARCHAR), ',' ORDER BY CAST(o_orderkey AS VARCHAR)) AS ks FROM orders o GROUP BY o_custkey"),
    "agg_max_by": "SELECT value, max_by(id, hi * 1000000 + lo) IS NOT NULL AS ok, max(hi) AS hi FROM @ship_supp t GROUP BY value",
    "agg_grouping_sets": "SELECT l_returnflag, l_linestatus, count(*) AS n FROM #lineitem l GROUP BY GROUPING SETS ((l_returnflag), (l_linestatus), ())",
    "agg_rollup": "SELECT l_returnflag, l_linestatus, count(*) AS n FROM #lineitem l GROUP BY ROLLUP (l_returnflag, l_linestatus)",
    "agg_cube": "SELECT l_returnflag, l_linestatus, count(*) AS n FROM #lineitem l GROUP BY CUBE (l_returnflag, l_linestatus)",
    "agg_pivot": ("SELECT * FROM (SELECT l_returnflag, l_linestatus FROM #lineitem l) PIVOT (count(*) FOR l_linestatus IN ('O' AS o, 'F' AS f))", "SELECT l_returnflag, nullif(count(*) FILTER (WHERE l_linestatus = 'O'), 0) AS o, nullif(count(*) FILTER (WHERE l_linestatus = 'F'), 0) AS f FROM lineitem GROUP BY 1"),
    "agg_filter_clause": "SELECT value, count(*) FILTER (WHERE hi - lo > 30) AS n FROM @ship_supp t GROUP BY value",
    "agg_having": "SELECT value, count(*) AS n FROM @ship_supp t GROUP BY value HAVING count(*) > 600",
    "win_rank": "SELECT id, rank() OVER (PARTITION BY value ORDER BY hi - lo DESC) AS r FROM @ship_supp t",
    "win_dense_rank": "SELECT id, dense_rank() OVER (PARTITION BY value ORDER BY lo) AS r FROM @ship_supp t",
    "win_row_number": "SELECT id, row_number() OVER (PARTITION BY value ORDER BY lo, id) AS r FROM @ship_supp t",
    "win_ntile": "SELECT id, ntile(4) OVER (PARTITION BY value ORDER BY lo, id) AS r FROM @ship_supp t",
    "win_percent_rank": "SELECT id, percent_rank() OVER (PARTITION BY value ORDER BY lo) AS r, cume_dist() OVER (PARTITION BY value ORDER BY lo) AS c FROM @ship_supp t",
    "win_lag_lead": "SELECT event_id, lag(event_id) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS a, lead(event_id) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS b FROM #events e",
    "win_rows_frame": "SELECT id, CAST(sum(hi - lo) OVER (PARTITION BY value ORDER BY lo, id ROWS BETWEEN 2 PRECEDING AND CURRENT ROW) AS BIGINT) AS s FROM @ship_supp t",
    "win_range_frame": "SELECT id, count(*) OVER (PARTITION BY value ORDER BY lo RANGE BETWEEN 7 PRECEDING AND 7 FOLLOWING) AS n FROM @ship_supp t",
    "win_islands": "SELECT value, g, min(lo) AS a, max(lo) AS b FROM (SELECT value, lo, lo - row_number() OVER (PARTITION BY value ORDER BY lo) AS g FROM (SELECT DISTINCT value, lo FROM @ship_supp t) d) e GROUP BY value, g",
    "sort_all": "SELECT id, lo FROM @ship t ORDER BY lo, id",
    "topk_global": "SELECT id, hi - lo AS len FROM @life t ORDER BY hi - lo DESC, id LIMIT 20",
    "topk_per_group": "SELECT id, value FROM (SELECT id, value, row_number() OVER (PARTITION BY value ORDER BY hi - lo DESC, id) AS r FROM @ship_supp t) x WHERE r <= 3",
    "limit_offset": "SELECT id FROM @ship t ORDER BY id LIMIT 10 OFFSET 5",
    "set_union_all": "SELECT lo AS d FROM @ship t UNION ALL SELECT hi FROM @ship u",
    "set_intersect": "SELECT lo AS d FROM @ship t INTERSECT SELECT lo FROM @life u",
    "set_except": "SELECT hi AS d FROM @ship t EXCEPT SELECT lo FROM @ship u",
    "set_distinct": "SELECT DISTINCT value, hi - lo AS len FROM @ship_supp t",
    "sub_scalar": "SELECT id FROM @life t WHERE hi - lo > (SELECT avg(hi - lo) FROM @life u)",
    "sub_exists": "SELECT o_orderkey FROM #orders o WHERE EXISTS (SELECT 1 FROM #lineitem l WHERE l_orderkey = o_orderkey AND l_shipdate < o_orderdate)",
    "sub_in": "SELECT id FROM @ship_supp t WHERE value IN (SELECT s_suppkey FROM #supplier s WHERE s_nationkey = 3)",
    "cte_search": "WITH w AS (SELECT id, value FROM @ship t WHERE lo <= 1031 AND hi >= 1000) SELECT count(*) AS n, min(value) AS a, max(value) AS b FROM w WHERE value BETWEEN 5000000 AND 6000000",
    "sample_hash": "SELECT id FROM @ship_supp t WHERE (lo * 7919 + value * 104729) % 100 < 5",
    "overlap_depth": "SELECT value, max(depth) AS depth FROM (SELECT value, CAST(sum(s) OVER (PARTITION BY value ORDER BY d, s DESC ROWS UNBOUNDED PRECEDING) AS BIGINT) AS depth FROM (SELECT value, lo AS d, 1 AS s FROM @ship_supp t UNION ALL SELECT value, hi + 1, -1 FROM @ship_supp u) e) f GROUP BY value",
    "coalesce_spans": "SELECT value, g, min(lo) AS lo, max(hi) AS hi FROM (SELECT *, CAST(sum(s) OVER (PARTITION BY value ORDER BY lo, hi ROWS UNBOUNDED PRECEDING) AS BIGINT) AS g FROM (SELECT value, lo, hi, CASE WHEN lo <= 1 + max(hi) OVER (PARTITION BY value ORDER BY lo, hi ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) THEN 0 ELSE 1 END AS s FROM @ship_supp t) e) f GROUP BY value, g",
    "coverage_length": "SELECT value, CAST(sum(hi - lo + 1) AS BIGINT) AS days FROM (SELECT value, g, min(lo) AS lo, max(hi) AS hi FROM (SELECT *, sum(s) OVER (PARTITION BY value ORDER BY lo, hi ROWS UNBOUNDED PRECEDING) AS g FROM (SELECT value, lo, hi, CASE WHEN lo <= 1 + max(hi) OVER (PARTITION BY value ORDER BY lo, hi ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) THEN 0 ELSE 1 END AS s FROM @ship_supp t) e) f GROUP BY value, g) h GROUP BY value",
    "fn_date": ("SELECT o_orderkey, year(o_orderdate) AS y, month(o_orderdate) AS m, CAST(datediff(o_orderdate, DATE'1995-01-01') AS BIGINT) AS d FROM #orders o", "SELECT o_orderkey, year(o_orderdate) AS y, month(o_orderdate) AS m, date_diff('day', DATE '1995-01-01', CAST(o_orderdate AS DATE)) AS d FROM orders o"),
    "fn_math": "SELECT id, round(sqrt(value), 6) AS s, abs(lo - hi) AS a, value % 97 AS m, floor(log2(hi)) AS l FROM @ship t",
    "fn_bits": ("SELECT id, lo & hi AS a, lo | hi AS o, lo ^ hi AS x, shiftright(hi, 3) AS r, shiftleft(lo, 2) AS l, CAST(bit_count(hi) AS BIGINT) AS c FROM @ship t", "SELECT id, lo & hi AS a, lo | hi AS o, xor(lo, hi) AS x, hi >> 3 AS r, lo << 2 AS l, CAST(bit_count(hi) AS BIGINT) AS c FROM @ship t"),
    "fn_string": "SELECT p_partkey, upper(p_brand) AS u, length(p_brand) AS n, substring(p_brand, 1, 5) AS s, lpad(p_brand, 12, '*') AS l, concat_ws('/', p_brand, CAST(p_size AS VARCHAR(9))) AS c FROM #part p",
    "fn_array": ("SELECT vec_id, round(aggregate(transform(embedding, x -> CAST(x AS DOUBLE) * x), 0D, (a, x) -> a + x), 4) AS n, size(filter(embedding, x -> x > 0)) AS p FROM #embeddings e", "SELECT vec_id, round(list_sum(list_transform(embedding, lambda x: CAST(x AS DOUBLE) * x)), 4) AS n, CAST(len(list_filter(embedding, lambda x: x > 0)) AS INTEGER) AS p FROM embeddings e"),
    "fn_map": ("SELECT p_partkey, element_at(map_from_entries(array(struct('size' AS k, p_size AS v), struct('key' AS k, CAST(p_partkey AS INT) AS v))), 'size') AS s FROM #part p", "SELECT p_partkey, p_size AS s FROM part p"),
    "fn_struct": ("SELECT id, s.a AS a, s.b - s.a AS len FROM (SELECT id, named_struct('a', lo, 'b', hi) AS s FROM @ship t) x", "SELECT id, lo AS a, hi - lo AS len FROM @ship t"),
    "fn_json": ("SELECT event_id, CAST(get_json_object(props, '$.k') AS BIGINT) AS k FROM #events e", "SELECT event_id, CAST(json_extract_string(props, '$.k') AS BIGINT) AS k FROM events e"),
    "fn_decimal": "SELECT o_orderkey, CAST(CAST(o_totalprice AS DECIMAL(12,2)) * 2 AS DOUBLE) AS d FROM #orders o",
    "fn_conditional": "SELECT id, coalesce(hi, lo) AS c, nullif(lo, 1000) AS n, greatest(lo, 1000) AS g, least(lo, 1000) AS l FROM @presence t",
}


#: Rows of a build side that are broadcast at once; a larger side is broadcast in blocks of its keys, one after another.
MAX_BROADCAST_ROWS = 1_000_000


def _by_status(orders: DataFrame, items: DataFrame, hint: str) -> DataFrame:
    joined = items.join(orders.hint(hint), F.col("l_orderkey") == F.col("o_orderkey"))
    return joined.groupBy("o_orderstatus").agg(F.count(F.lit(1)).alias("n"), F.sum("l_quantity").alias("q"))


def broadcast_blocks(orders: DataFrame, items: DataFrame) -> list[DataFrame]:
    """The broadcast join, a block of order keys each: every block is broadcast, and the blocks hold all rows."""
    blocks = max(1, -(-orders.count() // MAX_BROADCAST_ROWS))
    if blocks == 1:
        return [_by_status(orders, items, "broadcast")]
    own = lambda key, k: F.pmod(F.xxhash64(key), F.lit(blocks)) == k
    return [_by_status(orders.filter(own("o_orderkey", k)), items.filter(own("l_orderkey", k)), "broadcast") for k in range(blocks)]


def _hinted(hint: str) -> Callable[[SparkSession, str], DataFrame]:
    def query(spark: SparkSession, sf_dir: str) -> DataFrame:
        o = table(spark, sf_dir, "orders").select("o_orderkey", "o_orderstatus")
        items = table(spark, sf_dir, "lineitem").select("l_orderkey", "l_quantity")
        parts = broadcast_blocks(o, items) if hint == "broadcast" else [_by_status(o, items, hint)]
        whole = parts[0]
        if len(parts) > 1:  # a block is joined before the next is broadcast, so one is held at a time; a status a row is left of it
            whole = spark.createDataFrame([r for p in parts for r in p.collect()], whole.schema)
        return whole.groupBy("o_orderstatus").agg(F.sum("n").alias("n"), F.sum("q").cast("long").alias("q"))

    return query


_HINTED = "SELECT o_orderstatus, count(*) AS n, CAST(sum(l_quantity) AS BIGINT) AS q FROM lineitem JOIN orders ON l_orderkey = o_orderkey GROUP BY 1"


def as_of(spark: SparkSession, sf_dir: str) -> DataFrame:
    """For each event, the latest earlier purchase of the same user: a union and a running last value, no range join."""
    e = table(spark, sf_dir, "events").select("event_id", "user_id", "ts", "event_type")
    last = F.last(F.when(F.col("event_type") == "purchase", F.col("event_id")), ignorenulls=True)
    w = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(Window.unboundedPreceding, -1)
    return e.select("event_id", last.over(w).alias("purchase_id"))


_AS_OF = "SELECT a.event_id, (SELECT b.event_id FROM events b WHERE b.user_id = a.user_id AND b.event_type = 'purchase' AND (b.ts, b.event_id) < (a.ts, a.event_id) ORDER BY b.ts DESC, b.event_id DESC LIMIT 1) AS purchase_id FROM events a"


def join_theta(spark: SparkSession, sf_dir: str) -> DataFrame:
    """For each order, how many orders run strictly inside its span: all orders against all."""
    life = relation(spark, sf_dir, "life")
    return batch.inside_counts(life, life, 12)


_THETA = oracle("SELECT a.id, count(*) AS n FROM @life a JOIN @life b ON a.lo < b.lo AND a.hi > b.hi GROUP BY a.id")


def join_interval_value(spark: SparkSession, sf_dir: str) -> DataFrame:
    """For each shipment, how many overlap it at a price less than 5,000 away: all shipments against all."""
    ship = relation(spark, sf_dir, "ship")
    return batch.overlap_value_counts(ship, ship, 500000)


_INTERVAL_VALUE = oracle("SELECT a.id, count(*) AS n FROM @ship a JOIN @ship b ON a.lo <= b.hi AND a.hi >= b.lo AND abs(a.value - b.value) < 500000 GROUP BY a.id")


def _lateral(spark: SparkSession, sf_dir: str) -> DataFrame:
    from ..functions.sqlsurface import install

    install(spark)
    return spark.sql("SELECT q.p, s.id FROM VALUES (1000L), (1500L) AS q(p), LATERAL span_left(q.p, 12) AS n JOIN {ship} s ON s.node = n.node WHERE s.hi >= q.p", ship=relation(spark, sf_dir, "ship_supp"))


_LATERAL = f"SELECT p, id FROM (VALUES (1000::BIGINT), (1500)) q(p) JOIN ({relation_sql('ship_supp')}) r ON lo < p AND hi >= p AND list_max(list_transform(range(0, 12), lambda k: CASE WHEN (hi >> k) << k >= lo THEN ((hi >> k) << k) | (k::BIGINT << 50) ELSE 0 END)) & ((1::BIGINT << 50) - 1) < p"


def _depth_udaf(spark: SparkSession, sf_dir: str) -> DataFrame:
    @F.pandas_udf("long")
    def depth(lo: pd.Series, hi: pd.Series) -> int:
        days = np.concatenate([lo.to_numpy(), hi.to_numpy() + 1])
        steps = np.concatenate([np.ones(len(lo), int), -np.ones(len(hi), int)])
        return int(np.cumsum(steps[np.lexsort((-steps, days))]).max())

    return relation(spark, sf_dir, "ship_supp").groupBy("value").agg(depth("lo", "hi").alias("depth"))


def _coalesced_groups(spark: SparkSession, sf_dir: str) -> DataFrame:
    def merge(rows):
        rows = rows.sort_values(["lo", "hi"])
        fresh = rows["lo"] > rows["hi"].cummax().shift(fill_value=-2) + 1
        rows["g"] = fresh.cumsum()
        out = rows.groupby("g").agg(lo=("lo", "min"), hi=("hi", "max")).reset_index()
        out["value"] = rows["value"].iloc[0]
        return out[["value", "g", "lo", "hi"]]

    return relation(spark, sf_dir, "ship_supp").select("value", "lo", "hi").groupBy("value").applyInPandas(merge, "value long, g long, lo long, hi long")


def queries() -> dict[str, tuple[Callable, str | None]]:
    out: dict[str, tuple[Callable, str | None]] = {}
    for name, text in TEXTS.items():
        mine, other = (text, text) if isinstance(text, str) else text
        out[name] = (run_sql(mine), oracle(other))
    out |= {f"join_{n}": (_hinted(h), _HINTED) for n, h in (("broadcast", "broadcast"), ("shuffle_hash", "shuffle_hash"), ("sort_merge", "merge"))}
    out["join_asof"] = (as_of, _AS_OF)
    out["join_theta"] = (join_theta, _THETA)
    out["join_interval_value"] = (join_interval_value, _INTERVAL_VALUE)
    out["lateral_probe"] = (_lateral, _LATERAL)
    out["udaf_depth"] = (_depth_udaf, out["overlap_depth"][1])
    out["map_groups_coalesce"] = (_coalesced_groups, out["coalesce_spans"][1])
    out["agg_approx_distinct"] = (run_sql("SELECT l_returnflag, approx_count_distinct(l_partkey) AS n FROM #lineitem l GROUP BY l_returnflag"), None)
    out["fn_hash"] = (run_sql("SELECT p_partkey, xxhash64(p_brand) AS x, crc32(CAST(p_brand AS BINARY)) AS c FROM #part p"), None)
    return out
