"""Interval-only and combined searches: three disjoint pruned scans and a union.

Left nodes are probed in the upper-bound dataset, right nodes in the lower-bound dataset,
inner nodes need no comparison of bounds. The ranges of the leading key part choose files by
the stored manifest; node lists and bounds are literals that reach the Parquet scans. No
search of a single query shuffles.
"""

from __future__ import annotations

from collections.abc import Callable, Iterable, Mapping
from dataclasses import dataclass, field
from functools import reduce

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.curves import rect_runs
from ..plans.planner import IndexMix, cheapest, choose, preferred
from ..plans.probes import NodeSets, prepare
from ..plans.query import CombinedQuery
from ..sources.layouts import KNOWN, Layout, Stored, entries, write_layout

#: Runs up to which a run list becomes part of the filter; longer lists are capped to it.
MAX_RUNS = 48


@dataclass
class SpanIndex:
    """Datasets by layout and tree, in one domain; ``stored`` are those with a manifest."""

    height: int
    trees: Mapping[str, Mapping[str, DataFrame]] = field(default_factory=dict)
    layouts: Mapping[str, Layout] = field(default_factory=lambda: KNOWN)
    stored: Mapping[tuple[str, str], Stored] = field(default_factory=dict)

    def scan(self, layout: str, tree: str) -> DataFrame:
        return self.trees[layout][tree]

    def narrowed(self, layout: str, tree: str, ranges: list[tuple] | None) -> DataFrame:
        """The dataset, without the files that no range of the leading key part reaches."""
        found = self.stored.get((layout, tree))
        return self.scan(layout, tree) if found is None or ranges is None else found.narrowed(ranges)

    @property
    def available(self) -> set[str]:
        return set(self.trees)


def in_memory(rel: DataFrame, height: int, layouts: Iterable[str] = ("nvb",)) -> SpanIndex:
    """An index that registers on the fly, for relations not worth a dataset.

    Curve keys are materialised: a run list compares the key many times, and the optimiser
    would copy the whole key expression into each comparison.
    """
    from ..plans.shared import cut

    known = {n: KNOWN[n].fitted(rel, height) for n in layouts}
    trees = {n: {t: x.keyed(entries(rel, t)) for t in x.trees} for n, x in known.items()}
    return SpanIndex(height, {n: {t: cut(d) if known[n].merged else d for t, d in both.items()} for n, both in trees.items()}, known)


def write_index(rel: DataFrame, height: int, path: str, layouts: Iterable[str]) -> SpanIndex:
    """Write the datasets of several layouts and open them."""
    for n in layouts:
        write_layout(rel, KNOWN[n], path, height=height)
    return open_index(rel.sparkSession, height, path, layouts)


def open_index(spark: SparkSession, height: int, path: str | Mapping[str, str], layouts: Iterable[str]) -> SpanIndex:
    """``path``: one for all layouts, or one for each."""
    at = {n: path if isinstance(path, str) else path[n] for n in layouts}
    known = {n: KNOWN[n].coded(spark.read.parquet(f"{at[n]}/{n}/coding").first().coding) for n in layouts}
    stored = {(n, t): Stored(spark, f"{at[n]}/{n}/{t}", x.order) for n, x in known.items() for t in x.trees}
    return SpanIndex(height, {n: {t: stored[n, t].frame for t in x.trees} for n, x in known.items()}, known, stored)


def _any(column: str, runs: list[tuple[int, int]]) -> Column:
    """One of the ranges, as one parsed expression: a search has up to a hundred of them."""
    return F.expr(" OR ".join(f"{column} BETWEEN {a} AND {b}" for a, b in runs) or "false")


def _one_of(column: str, values: Iterable[int]) -> Column:
    found = ", ".join(map(str, values))
    return F.expr(f"{column} IN ({found})" if found else "false")


def curve_runs(layout: Layout, q: CombinedQuery, nodes: NodeSets, branch: int, height: int, cap: int | None = MAX_RUNS) -> list[tuple[int, int]] | None:
    """Ranges of the curve key that hold everything the branch can return; None: all."""
    if layout.merged is None or q.v1 is None or isinstance(q.v1, str):
        return None
    v1, v2 = layout.codec.bounds(q.v1, q.v2)
    at = layout.places
    if v1 > v2:
        return []
    if layout.merged == ("value", "bound"):
        if branch == 3:
            return None
        low, high = (at.code(q.q_lo), at.top) if branch == 1 else (0, at.code(q.q_hi))
        return rect_runs(v1, v2, low, high, layout.bits, layout.curve, cap)
    if branch == 3:
        return rect_runs(at.code(q.q_lo), at.code(q.q_hi), v1, v2, layout.bits, layout.curve, cap)
    strips = [run for n in sorted({at.code(n) for n in (nodes.left if branch == 1 else nodes.right)}) for run in rect_runs(n, n, v1, v2, layout.bits, layout.curve, cap and 4)]
    return sorted(strips)


@dataclass(frozen=True)
class Branch:
    """One scan: the tree, ranges of the leading key part (None: all), the terms of its filter, and how to build it."""

    tree: str
    ranges: list[tuple] | None
    terms: int
    filter: Callable[[], Column]


def branch_plan(layout: Layout, q: CombinedQuery, nodes: NodeSets, branch: int, height: int) -> Branch:
    """How a layout answers a branch."""
    tree = "hi" if branch == 1 else "lo"
    own = {1: nodes.left, 2: nodes.right, 3: None}[branch]
    runs = curve_runs(layout, q, nodes, branch, height)
    if layout.order[0] == "node":
        ranges = [nodes.inner] if own is None else [(n, n) for n in own]
    elif layout.order[0] == "value":
        ranges = None if q.v1 is None else [(q.v1, q.v2)]
    else:
        ranges = runs

    def condition() -> Column:
        if own is None:
            c = _any("node", [nodes.inner])
        else:
            c = _one_of("node", own) & F.expr(f"bound >= {q.q_lo}" if branch == 1 else f"bound <= {q.q_hi}")
        c = c & q.value_predicate()
        return c if runs is None else c & _any("key", runs)

    return Branch(tree, ranges, len(own or ()) + len(runs or ()), condition)


def branches(ix: SpanIndex, q: CombinedQuery, mix: IndexMix) -> list[DataFrame]:
    """The three scans: id, value, node, bound."""
    nodes = prepare(q.q_lo, q.q_hi, ix.height)
    out = []
    for k, n in enumerate((mix.left, mix.right, mix.inner), 1):
        b = branch_plan(ix.layouts[n], q, nodes, k, ix.height)
        out.append(ix.narrowed(n, b.tree, b.ranges).filter(b.filter()).select("id", "value", "node", "bound"))
    return out


def mixed(ix: SpanIndex, q: CombinedQuery, mix: IndexMix) -> DataFrame:
    """Ids of the answer, each branch from its own layout."""
    if q.q_lo is None:
        ranges = [(q.v1, q.v2)] if ix.layouts[mix.inner].order[0] == "value" else None
        return ix.narrowed(mix.inner, "lo", ranges).filter(q.value_predicate()).select("id")
    return reduce(DataFrame.unionByName, [b.select("id") for b in branches(ix, q, mix)])


def combined(ix: SpanIndex, q: CombinedQuery, layout: str) -> DataFrame:
    """The answer from one layout."""
    return mixed(ix, q, IndexMix(layout, layout, layout))


def plan(ix: SpanIndex, q: CombinedQuery, hint: IndexMix | None = None) -> IndexMix:
    """The mix for a query: by the manifests' counts where every layout at hand has one, else by the table of preferences.

    For each branch the layout whose files hold the fewest rows that the leading key ranges
    reach; of equal ones the one with the fewest filter terms, then the preferred one.
    """
    if hint is not None or q.q_lo is None or not all((n, t) in ix.stored for n in ix.available for t in ix.layouts[n].trees):
        return choose(q.kind, ix.available, hint)
    nodes = prepare(q.q_lo, q.q_hi, ix.height)

    def costs(branch: int) -> dict[str, tuple[int, int]]:
        out = {}
        for n in ix.available & set(preferred(q.kind, branch)):
            b = branch_plan(ix.layouts[n], q, nodes, branch, ix.height)
            out[n] = (ix.stored[n, b.tree].rows(b.ranges if b.ranges is not None else [(None, None)]), b.terms)
        return out

    return IndexMix(*(cheapest(q.kind, k, costs(k)) for k in (1, 2, 3)))


def planned(ix: SpanIndex, q: CombinedQuery, hint: IndexMix | None = None) -> DataFrame:
    """The answer by the planner's mix among the layouts at hand."""
    return mixed(ix, q, plan(ix, q, hint))


def intersect(ix: SpanIndex, q_lo: int, q_hi: int, layout: str = "nb") -> DataFrame:
    return combined(ix, CombinedQuery(q_lo, q_hi), layout)


def stab(ix: SpanIndex, point: int, layout: str = "nb") -> DataFrame:
    return intersect(ix, point, point, layout)


def branch_counts(ix: SpanIndex, q: CombinedQuery, layout: str) -> DataFrame:
    """Rows of each branch."""
    tagged = [b.select(F.lit(k).alias("branch")) for k, b in enumerate(branches(ix, q, IndexMix(layout, layout, layout)), 1)]
    return reduce(DataFrame.unionByName, tagged).groupBy("branch").agg(F.count(F.lit(1)).alias("n"))
