"""Open ends (now, infinity) and the thirteen interval relations."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..plans.backbone import fork, path
from ..plans.planner import IndexMix
from ..plans.query import CombinedQuery
from .search import SpanIndex, mixed

INFINITY_NODE, NOW_NODE = -1, -2
RELATIONS = ("before", "after", "meets", "met_by", "overlaps", "overlapped_by", "starts", "started_by", "during", "contains", "finishes", "finished_by", "equals")


def register_open_ends(rel: DataFrame) -> DataFrame:
    """Open spans get the reserved node of their kind."""
    node = F.when(F.col("hi_kind") == "infinity", F.lit(INFINITY_NODE)).when(F.col("hi_kind") == "now", F.lit(NOW_NODE)).otherwise(F.col("node"))
    return rel.withColumn("node", node.cast("long"))


def search(ix: SpanIndex, q_lo: int, q_hi: int, now: int | None = None, v1: int | None = None, v2: int | None = None, layout: str = "nvb") -> DataFrame:
    """Ids of spans that meet the query, from an index whose open ends stand at their reserved nodes. Two more probes than a closed search."""
    q = CombinedQuery(q_lo, q_hi, v1, v2)
    found = mixed(ix, q, IndexMix(layout, layout, layout))
    probes = [(INFINITY_NODE, q_hi)]
    if now is not None and q_lo <= now:
        probes.append((NOW_NODE, min(q_hi, now)))
    ranges = [(n, n) for n, _ in probes] if ix.layouts[layout].order[0] == "node" else None
    meets = F.lit(False)
    for n, last in probes:
        meets = meets | ((F.col("node") == n) & (F.col("bound") <= last))
    return found.unionByName(ix.narrowed(layout, "lo", ranges).filter(meets & q.value_predicate()).select("id"))


def relation_filter(name: str, a: int, b: int, height: int) -> tuple[list[tuple], Column]:
    """(ranges of nodes, exact residual) of data spans [lo, hi] in a relation to [a, b]."""
    lo, hi = F.col("lo"), F.col("hi")
    pa, pb = path(a, height), path(b, height)
    on = lambda p, keep=lambda n: True: [(n, n) for n in p if keep(n)]
    return {
        "before": ([(1, a - 1)], hi < a),
        "after": ([(b + 1, None)], lo > b),
        "meets": (on(pa, lambda n: n <= a), (hi == a) & (lo < a) & F.lit(b > a)),
        "met_by": (on(pb, lambda n: n >= b), (lo == b) & (hi > b) & F.lit(a < b)),
        "overlaps": (on(pa, lambda n: n < b), (lo < a) & (hi > a) & (hi < b)),
        "overlapped_by": (on(pb, lambda n: n > a), (lo > a) & (lo < b) & (hi > b)),
        "starts": (on(pa, lambda n: a <= n < b), (lo == a) & (hi < b)),
        "started_by": (on(pa, lambda n: n >= a), (lo == a) & (hi > b)),
        "finishes": (on(pb, lambda n: a < n <= b), (hi == b) & (lo > a)),
        "finished_by": (on(pb, lambda n: n <= b), (hi == b) & (lo < a)),
        "during": ([(a + 1, b - 1)], (lo > a) & (hi < b)),
        "contains": (on(pa, lambda n: n in pb), (lo < a) & (hi > b)),
        "equals": ([(fork(a, b), fork(a, b))], (lo == a) & (hi == b)),
    }[name]


# The relations as plain conditions, for oracles.
RELATION_SQL = {
    "before": "hi < {a}", "after": "lo > {b}", "meets": "hi = {a} AND lo < {a} AND {b} > {a}", "met_by": "lo = {b} AND hi > {b} AND {a} < {b}", "overlaps": "lo < {a} AND hi > {a} AND hi < {b}", "overlapped_by": "lo > {a} AND lo < {b} AND hi > {b}",
    "starts": "lo = {a} AND hi < {b}", "started_by": "lo = {a} AND hi > {b}", "finishes": "hi = {b} AND lo > {a}", "finished_by": "hi = {b} AND lo < {a}", "during": "lo > {a} AND hi < {b}", "contains": "lo < {a} AND hi > {b}", "equals": "lo = {a} AND hi = {b}",
}


def relate(ix: SpanIndex, name: str, a: int, b: int, v1: int | None = None, v2: int | None = None, layout: str = "nvb") -> DataFrame:
    """Ids of spans in the named relation to [a, b], with a value in [v1, v2] if given: one scan of the lower-bound dataset at the relation's nodes."""
    ranges, exact = relation_filter(name, a, b, ix.height)
    points, on = [x for x, y in ranges if x == y], F.lit(False)
    for x, y in ranges:
        if x != y:
            on = on | (F.col("node") >= x if y is None else F.col("node").between(x, y))
    on = on | F.col("node").isin(points) if points else on
    value = F.lit(True) if v1 is None else F.col("value").between(v1, v2)
    spans = ix.narrowed(layout, "lo", ranges).filter(on & value).select("id", F.col("bound").alias("lo"), F.col("other").alias("hi"))
    return spans.filter(exact).select("id")
