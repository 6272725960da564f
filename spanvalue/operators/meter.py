"""Cost measures: candidates, runs and modelled page reads, by technique, query and branch.

Each technique is a list of scans: a sorted order, the key ranges that it reads, and which
entries it reads (probe) and are part of the answer (match). An order is shuffled into ranges
whose rows are counted first, so each is sorted and measured on its own and none is written: key
ranges become slices by binary search, conditions are evaluated within slices, and a range reports
counts and its first and last page and run. A window over ranges joins what a boundary
cuts. Work grows with the entries read, not with rows times queries.

Pages are ``pos div PAGE_ENTRIES``. ``pages``: those of all entries read (one range for each
equality prefix); ``skip_pages``: those that hold a match; ``cold_pages``: ``pages`` and a
descent for each probe.
"""

from __future__ import annotations

import re
from collections.abc import Callable, Iterator
from dataclasses import dataclass
from itertools import pairwise

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.codecs import MAX_BITS
from ..plans.probes import NodeSets, prepare
from ..plans.query import CombinedQuery
from ..sources import layouts
from ..sources.layouts import LAYOUTS, PAGE_ENTRIES, Layout, bin_of, entries, ranges_in_order
from .search import curve_runs

#: Conditions over e (entries) and q (queries): SQL, and (column, least, greatest) where a null leaves a side open.
CONDITIONS = {
    "value": ("e.value BETWEEN q.v1 AND q.v2", lambda q: [("value", q.v1, q.v2)]),
    "inner": ("e.node BETWEEN q.q_lo AND q.q_hi", lambda q: [("node", q.q_lo, q.q_hi)]),
    "late": ("e.bound >= q.q_lo", lambda q: [("bound", q.q_lo, None)]),
    "early": ("e.bound <= q.q_hi", lambda q: [("bound", None, q.q_hi)]),
    "begun": ("e.lo <= q.q_hi", lambda q: [("lo", None, q.q_hi)]),
    "meets": ("e.lo <= q.q_hi AND e.hi >= q.q_lo", lambda q: [("lo", None, q.q_hi), ("hi", q.q_lo, None)]),
    "begun_of_point": ("(q.v1 < q.v2 OR e.lo <= q.q_hi)", lambda q: [("lo", None, q.q_hi)] if q.v1 == q.v2 else []),
    "left": ("list_contains(q.left_nodes, e.node)", None),
    "right": ("list_contains(q.right_nodes, e.node)", None),
    "none": ("false", lambda q: [("pos", 1, 0)]),
}


@dataclass(frozen=True)
class Scan:
    """``nodes``: 'left', 'right' or None, the nodes that are probed one by one; ``probe`` and ``match`` name CONDITIONS."""

    branch: int
    tree: str
    order: tuple[str, ...]
    nodes: str | None
    probe: tuple[str, ...]
    match: tuple[str, ...]

    def sql(self, which: str) -> str:
        return " AND ".join(CONDITIONS[c][0] for c in getattr(self, which)) or "true"


def layout_scans(layout: Layout, kind: str) -> list[Scan]:
    """What one layout reads for a query type, branch by branch."""
    out = []
    point = kind[0] == "V"
    for branch, tree, side, bd in ((1, "hi", "left", "late"), (2, "lo", "right", "early")):
        wide = layout.name == "vnb" and not point
        if layout.name in ("vnb", "nvb"):
            probe = ("value", bd) if point else ("value",)
        elif layout.name == "nbv":
            probe = (bd,)
        else:
            probe = ("value", bd) if layout.name.startswith("n_vb") else ("value",)
        out.append(Scan(branch, tree, layout.order, None if wide else side, probe, ("value", bd, side) if wide else ("value", bd)))
    if layout.name == "vnb":
        inner = ("value", "inner") if point else ("value",)
    elif layout.name == "nvb":
        inner = ("value", "inner") if kind[1] == "S" else ("inner",)
    else:
        inner = ("value", "inner") if layout.name.startswith("nv_b") else ("inner",)
    out.append(Scan(3, "lo", layout.order, None, inner, ("value", "inner")))
    return out


_NB = ("node", "bound")
#: The baselines over one sorted dataset or two. Composite indexes: one scan over entries with
#: both bounds. List intersection: the value list (branch 4) and the interval index in full.
#: Pipelines: the first index in full, then a lookup of each survivor in id order (branch 5).
BASELINES = {
    "c_luv": [Scan(1, "both", ("lo", "hi", "value"), None, ("begun",), ("meets", "value"))],
    "c_vlu": [Scan(1, "both", ("value", "lo", "hi"), None, ("value", "begun_of_point"), ("meets", "value"))],
    "intersection": [
        Scan(1, "hi", _NB, "left", ("late",), ("late", "value")), Scan(2, "lo", _NB, "right", ("early",), ("early", "value")), Scan(3, "lo", _NB, None, ("inner",), ("inner", "value")),
        Scan(4, "both", ("value",), None, ("value",), ("none",)),
    ],
    "pipe_value_first": [Scan(4, "both", ("value",), None, ("value",), ("none",)), Scan(5, "both", ("id",), None, ("value",), ("meets", "value"))],
    "pipe_interval_first": [
        Scan(1, "hi", _NB, "left", ("late",), ("none",)), Scan(2, "lo", _NB, "right", ("early",), ("none",)), Scan(3, "lo", _NB, None, ("inner",), ("none",)),
        Scan(5, "both", ("id",), None, ("meets",), ("meets", "value")),
    ],
}
#: Other techniques: the packed tree of rectangles and the spatial variant are measured by functions of their own.
RECTANGLES, SPATIAL = "packed_rectangles", "spatial_segments"


def scans_of(technique: str, kind: str) -> list[Scan]:
    return BASELINES[technique] if technique in BASELINES else layout_scans(LAYOUTS[technique], kind)


#: Stands for no value in orders: below every query.
NOTHING = -(1 << 63)


def _reads(conditions: tuple[str, ...]) -> set[str]:
    """Columns of entries that conditions look at."""
    return {c for name in conditions for c in re.findall(r"\be\.(\w+)", CONDITIONS[name][0])}


def sorted_entries(rel: DataFrame, tree: str, layout: Layout | None) -> DataFrame:
    """The entries of an order, with their key; what has no value stands first."""
    frame = entries(rel, tree)
    frame = layout.keyed(frame) if layout is not None else frame
    return frame.select("id", *[F.coalesce(c, F.lit(NOTHING)).alias(c) for c in ("value", "bound", "lo", "hi", "node", "key") if c in frame.columns])


def depth(n: int, fanout: int = PAGE_ENTRIES) -> int:
    """Levels of a search tree over ``n`` entries."""
    levels, reach = 1, fanout
    while reach < n:
        levels, reach = levels + 1, reach * fanout
    return levels


def descents(probes: int, entries_: int, fanout: int = PAGE_ENTRIES) -> int:
    """Cold page reads on the way to the leaves: one descent a probe."""
    return probes * depth(entries_, fanout)


_COUNTS = ("n_results", "candidates", "runs", "pages", "skip_pages")
_PARTIAL = pa.schema([("scan", pa.int32()), ("query", pa.int32()), ("at", pa.int64()), *[(c, pa.int64()) for c in (*_COUNTS, "first_page", "last_page", "first_hit", "last_hit")]])


def _slices(lead: np.ndarray, ranges: list[tuple]) -> list[tuple[int, int]]:
    """Index ranges of a sorted column, merged and in order."""
    found = sorted((0 if a is None else int(np.searchsorted(lead, a)), len(lead) if b is None else int(np.searchsorted(lead, b, side="right"))) for a, b in ranges)
    out: list[tuple[int, int]] = []
    for a, b in found:
        if a < b:
            if out and a <= out[-1][1]:
                out[-1] = (out[-1][0], max(b, out[-1][1]))
            else:
                out.append((a, b))
    return out


def _holds(part: dict[str, np.ndarray], conditions: list[tuple]) -> np.ndarray:
    ok = np.ones(len(part["pos"]), dtype=bool)
    for column, a, b in conditions:
        if a is not None:
            ok &= part[column] >= a
        if b is not None:
            ok &= part[column] <= b
    return ok


def _lead_ranges(scan: Scan, q: CombinedQuery, nodes: NodeSets, sides: dict, layout: Layout | None, height: int) -> list[tuple]:
    lead = scan.order[0]
    if lead == "key":
        return (curve_runs(layout, q, nodes, scan.branch, height) if scan.branch == 3 else None) or [(None, None)]
    if scan.nodes and lead == "node":
        return [(n, n) for n in sides[scan.nodes]]
    for c in (*scan.probe, *scan.match):
        for column, a, b in CONDITIONS[c][1](q) if CONDITIONS[c][1] else ():
            if column == lead and c in scan.probe:
                return [(a, b)]
    return [(None, None)]


def by_bin(batches: Iterator[pa.RecordBatch], name: str = "bin") -> Iterator[tuple[int, dict[str, np.ndarray]]]:
    """Each range of a task with its columns, which are held at once."""
    held = list(batches)
    if not held:
        return
    whole = {c: x.to_numpy() for c, x in zip(held[0].schema.names, pa.Table.from_batches(held).columns, strict=True)}
    number = whole.pop(name)
    at = [0, *(np.flatnonzero(np.diff(number)) + 1).tolist(), len(number)]
    for a, b in pairwise(at):
        if a < b:
            yield int(number[a]), {c: v[a:b] for c, v in whole.items()}


def joined_ranges(ranges: DataFrame, run: Callable) -> DataFrame:
    """Counts of each scan and query over all ranges: what two ranges share at a boundary counts once."""
    from ..plans.shared import stored

    schema = "scan int, query int, at long, " + ", ".join(f"{f.name} long" for f in list(_PARTIAL)[3:])
    parts = stored(ranges.mapInArrow(run, schema))  # a row a range, scan and query; the shuffle goes
    before = Window.partitionBy("scan", "query").orderBy("at").rowsBetween(Window.unboundedPreceding, -1)
    last_page, last_hit = F.last("last_page", True).over(before), F.last("last_hit", True).over(before)
    shared = lambda c: F.coalesce(c.cast("long"), F.lit(0).cast("long"))
    joined = parts.withColumns({
        "runs": F.col("runs") - shared(last_hit + 1 == F.col("first_hit")),
        "pages": F.col("pages") - shared(last_page == F.col("first_page")),
        "skip_pages": F.col("skip_pages") - shared(F.floor(last_hit / PAGE_ENTRIES) == F.floor(F.col("first_hit") / PAGE_ENTRIES)),
    })
    out = joined.groupBy("scan", "query").agg(*[F.sum(c).alias(c) for c in _COUNTS])
    out.stored_at = parts.stored_at
    return out


def measure(ranges: DataFrame, starts: list[int], scans: list[tuple[str, Scan]], queries: list[tuple], height: int, layout: Layout | None = None) -> DataFrame:
    """(scan, query: numbers in the two lists) and the counts of every scan of one order, cut into ``ranges``. ``scans``: (q_type, scan); ``queries``: (q_id, q_type, q_lo, q_hi, v1, v2)."""
    lead = scans[0][1].order[0]
    work = []
    for k, (_, kind, q_lo, q_hi, v1, v2) in enumerate(queries):
        q, nodes = CombinedQuery(q_lo, q_hi, v1, v2), prepare(q_lo, q_hi, height)
        sides = {"left": nodes.left, "right": nodes.right}
        for j, (of, scan) in enumerate(scans):
            if of == kind:
                probe = [x for c in scan.probe for x in CONDITIONS[c][1](q)]
                match = [x for c in scan.match if CONDITIONS[c][1] for x in CONDITIONS[c][1](q)]
                isin = [sides[c] for c in scan.match if CONDITIONS[c][1] is None]
                only = [sides[scan.nodes]] if scan.nodes and lead != "node" else []
                work.append((j, k, probe, match, isin, only, _lead_ranges(scan, q, nodes, sides, layout, height)))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for number, whole in by_bin(batches):
            yield from of_range(starts[number], whole)

    def of_range(first: int, whole: dict[str, np.ndarray]) -> Iterator[pa.RecordBatch]:
        place = whole["pos"] = first + np.arange(len(next(iter(whole.values()))))
        rows = []
        for j, k, probe, match, isin, only, ranges in work:
            reads, hits = [], []
            for a, b in _slices(whole[lead], ranges) if lead in whole else [(0, len(place))]:
                part = {c: v[a:b] for c, v in whole.items()}
                ok = _holds(part, probe)
                for own in only:
                    ok &= np.isin(part["node"], own)
                hit = ok & _holds(part, match)
                for own in isin:
                    hit &= np.isin(part["node"], own)
                reads.append(part["pos"][ok])
                hits.append(part["pos"][hit])
            read, hit = (np.concatenate(x) if x else np.zeros(0, np.int64) for x in (reads, hits))
            if len(read):
                pages, skip = np.unique(read // PAGE_ENTRIES), np.unique(hit // PAGE_ENTRIES)
                runs = int((np.diff(hit) > 1).sum()) + 1 if len(hit) else 0
                ends = (int(hit[0]), int(hit[-1])) if len(hit) else (None, None)
                rows.append((j, k, first, len(hit), len(read), runs, len(pages), len(skip), int(pages[0]), int(pages[-1]), *ends))
        if rows:
            yield pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(zip(*rows, strict=True), _PARTIAL, strict=True)], schema=_PARTIAL)

    return joined_ranges(ranges, run)


def probes_of(scan: Scan, q_lo: int, q_hi: int, height: int) -> int:
    """Key ranges that a scan descends to: one for each side node, else one."""
    if scan.nodes is None:
        return 1
    nodes = prepare(q_lo, q_hi, height)
    return len(nodes.left if scan.nodes == "left" else nodes.right)


def _sampled(rel: DataFrame, n: int) -> DataFrame:
    """Rows from which ranges of any order take their boundaries; one range needs none."""
    from ..plans.shared import cut

    bins = -(-n // layouts.BIN_ENTRIES)
    return cut(rel.sample(min(1.0, layouts.BIN_SAMPLE * bins / max(1, n)), 7)) if bins > 1 else rel


def profile(rel: DataFrame, queries: list[tuple], height: int, techniques: list[str], kinds: list[str], only: tuple[str, ...] | None = None) -> DataFrame:
    """technique, q_type, q_id, branch and measures: a row for each scan of each query, also where nothing is read.

    ``queries``: (q_id, q_type, q_lo, q_hi, v1, v2). An order is shuffled once, whoever reads it, with the
    columns that its scans look at, and is measured from the shuffle; ids only go along where equal
    keys differ in such a column. One shuffle is on disk at a time. ``only``: scans in this order and no others.
    """
    from ..plans.shared import cut, discard

    spark = rel.sparkSession
    rel = rel.filter("lo <= hi").select("id", "value", "lo", "hi", "node")
    n, least, most, top = rel.agg(F.count(F.lit(1)), F.min("value"), F.max("value"), F.max("hi")).first()
    levels, sampled = depth(n), _sampled(rel, n)
    coded = (least or 0) >= 0 and max(most or 0, top or 0) < 1 << MAX_BITS  # a curve key tells its parts
    uses: dict[tuple, list[tuple[str, str, Scan]]] = {}
    for t in techniques:
        for kind in kinds:
            for s in scans_of(t, kind):
                # plain orders are shared by name of their parts, curve orders belong to their layout
                key = (s.tree, s.order, t if LAYOUTS.get(t) is not None and LAYOUTS[t].merged else None)
                uses.setdefault(key, []).append((t, kind, s))
    out = None
    for (tree, order, curve), of in uses.items():
        layout = LAYOUTS[curve] if curve else None
        of = [(t, k, s) for t, k, s in of if any(q[1] == k for q in queries)]
        if not of or only not in (None, order):
            continue
        seen = set().union(*(_reads((*s.probe, *s.match, *([s.nodes] if s.nodes else []))) for _, _, s in of))
        told = {*order, *(layout.merged if layout is not None and coded else ())}
        keys = [*order, *(["id"] if seen - told and "id" not in order else [])]
        columns = sorted({*seen, *(c for c in order if c != "id")})
        ranges, starts = ranges_in_order(sorted_entries(rel, tree, layout), sorted_entries(sampled, tree, layout), keys, n, columns)
        counts = measure(ranges, starts, [(k, s) for _, k, s in of], queries, height, layout)
        base = [(j, k, t, kind, q[0], s.branch, probes_of(s, q[2], q[3], height) * levels) for j, (t, kind, s) in enumerate(of) for k, q in enumerate(queries) if q[1] == kind]
        frame = spark.createDataFrame(base, "scan int, query int, technique string, q_type string, q_id int, branch int, descents long")
        found = frame.join(F.broadcast(counts), ["scan", "query"], "left").select("technique", "q_type", "q_id", "branch", *[F.coalesce(c, F.lit(0).cast("long")).alias(c) for c in _COUNTS], "descents")
        found = cut(found.coalesce(1))  # a row a scan and query
        discard(counts)
        out = found if out is None else out.unionByName(found)
    return cut(out.withColumn("cold_pages", F.col("pages") + F.col("descents")).drop("descents").coalesce(8))


_BOX = ("x1", "x2", "y1", "y2")
_PACKED = ("query", "at", "leaves", "candidates", "n_results", "runs", "skip_pages", "first_hit", "last_hit", "node", *_BOX)


def rectangles_profile(rel: DataFrame, queries: list[tuple], fanout: int = PAGE_ENTRIES) -> DataFrame:
    """The same for the packed tree of rectangles: pages are the leaf and directory pages whose boxes meet the query; a directory page is read cold once.

    Rows of equal bounds and value may change places, so no id is shuffled; the pages of a slab are whole, so each slab is measured on its own.
    """
    from ..plans.shared import cut, discard, stored
    from .baselines import slab_entries

    spark = rel.sparkSession
    segments = rel.filter("lo <= hi AND value IS NOT NULL").select(F.expr("lo + hi").alias("m"), "value", "lo", "hi")
    n = segments.count()
    slab = slab_entries(n, PAGE_ENTRIES)
    by_middle, starts = ranges_in_order(segments, _sampled(segments, n), ["m", "value", "lo"], n, ["value", "lo", "hi"])
    parts = max(1, -(-n // layouts.BIN_ENTRIES))
    group = max(1, -(-(n // slab + 1) // parts))  # slabs of a task

    def place(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for number, whole in by_bin(batches):
            at = (starts[number] + np.arange(len(whole["lo"]))) // slab
            yield pa.RecordBatch.from_arrays([pa.array(x) for x in (at, whole["value"], whole["lo"], whole["hi"])], ["slab", "value", "lo", "hi"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for number, whole in by_bin(batches, "slab"):
            yield from of_slab(number * slab, whole)

    def of_slab(first: int, whole: dict[str, np.ndarray]) -> Iterator[pa.RecordBatch]:
        lo, hi, value = whole["lo"], whole["hi"], whole["value"]
        at = np.arange(0, len(lo), PAGE_ENTRIES)
        size = np.diff(np.append(at, len(lo)))
        x1, x2, y1, y2 = np.minimum.reduceat(lo, at), np.maximum.reduceat(hi, at), np.minimum.reduceat(value, at), np.maximum.reduceat(value, at)
        page = first // PAGE_ENTRIES + np.arange(len(at))
        up = np.flatnonzero(np.diff(page // fanout, prepend=-1))  # pages of a directory page that lie in this slab
        boxes = zip((page[up] // fanout).tolist(), *(f.reduceat(x, up).tolist() for f, x in ((np.minimum, x1), (np.maximum, x2), (np.minimum, y1), (np.maximum, y2))), strict=True)
        rows = [(None,) * 9 + b for b in boxes]
        for k, (_, _, q_lo, q_hi, v1, v2) in enumerate(queries):
            met = np.flatnonzero((x1 <= q_hi) & (x2 >= q_lo) & (y1 <= v2) & (y2 >= v1))
            if len(met):
                own = (at[met][:, None] + np.arange(PAGE_ENTRIES)).ravel()
                own = own[own < len(lo)]
                hit = first + own[(lo[own] <= q_hi) & (hi[own] >= q_lo) & (value[own] >= v1) & (value[own] <= v2)]
                ends = (int(hit[0]), int(hit[-1])) if len(hit) else (None, None)
                rows.append((k, first, len(met), int(size[met].sum()), len(hit), int((np.diff(hit) > 1).sum()) + 1 if len(hit) else 0, len(np.unique(hit // PAGE_ENTRIES)), *ends, *(None,) * 5))
        yield pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in zip(*rows, strict=True)], list(_PACKED))

    slabs = by_middle.mapInArrow(place, "slab long, value long, lo long, hi long").repartitionById(parts, F.floor(F.col("slab") / group).cast("int"))
    found = stored(slabs.sortWithinPartitions("slab", "value", "lo", "hi").mapInArrow(run, ", ".join(f"{c} long" for c in _PACKED)))
    last_hit = F.last("last_hit", True).over(Window.partitionBy("query").orderBy("at").rowsBetween(Window.unboundedPreceding, -1))
    joined = found.filter("query IS NOT NULL").withColumn("runs", F.col("runs") - F.coalesce((last_hit + 1 == F.col("first_hit")).cast("long"), F.lit(0).cast("long")))
    hits = joined.groupBy("query").agg(*[F.sum(c).alias(c) for c in ("leaves", "candidates", "n_results", "runs", "skip_pages")])
    q = spark.createDataFrame([(k, *x) for k, x in enumerate(queries)], "query long, q_id int, q_type string, q_lo long, q_hi long, v1 long, v2 long").coalesce(1)
    above = found.filter("node IS NOT NULL").groupBy("node").agg(F.min("x1").alias("x1"), F.max("x2").alias("x2"), F.min("y1").alias("y1"), F.max("y2").alias("y2"))
    ups = above.join(F.broadcast(q), F.expr("x1 <= q_hi AND x2 >= q_lo AND y1 <= v2 AND y2 >= v1")).groupBy("query").agg(F.count(F.lit(1)).alias("ups"))
    every = q.select("query", "q_type", "q_id").join(hits, "query", "left").join(ups, "query", "left").fillna(0)
    pages = F.col("leaves") + F.col("ups")
    out = every.select(F.lit(RECTANGLES).alias("technique"), "q_type", "q_id", F.lit(1).alias("branch"), "n_results", "candidates", "runs", pages.alias("pages"), "skip_pages", (pages + F.col("ups")).alias("cold_pages"))
    out = cut(out)
    discard(found)
    return out


def _reached(ranges: list[tuple[int, int]]) -> tuple[np.ndarray, np.ndarray]:
    """Disjoint ranges of nodes, in order: first and last nodes."""
    out: list[list[int]] = []
    for a, b in sorted(ranges):
        if out and a <= out[-1][1]:
            out[-1][1] = max(out[-1][1], b)
        else:
            out.append([a, b])
    return tuple(np.array([r[k] for r in out], dtype=np.int64) for k in (0, 1))


def spatial_profile(rel: DataFrame, queries: list[tuple], bits: int, max_runs: int = 32) -> DataFrame:
    """The same for segments on a curve: pieces in both trees of an interval index on curve space; ``n_results`` counts pieces, as duplicates are read too.

    Pieces are made from each batch of segments. Those at nodes that no query reads are only counted, between
    the nodes that are read, which gives the others their places; so few of them are written or sorted.
    """
    from ..plans.shared import cut, discard, stored
    from .baselines import pieces_of, rectangle_probes

    spark, out = rel.sparkSession, None
    segments = rel.filter("lo <= hi AND value IS NOT NULL").select("id", "lo", "hi", "value")
    probes = [rectangle_probes(CombinedQuery(*q[2:]), bits, max_runs) for q in queries]
    for branch, end in ((1, "last"), (3, "first")):
        ranges = [[(n, n) for n in sorted(sides)] if branch == 1 else runs for sides, runs in probes]
        begins, ends = _reached([r for own in ranges for r in own])

        def reach(batches: Iterator[pa.RecordBatch], begins: np.ndarray = begins, ends: np.ndarray = ends, end: str = end) -> Iterator[pa.RecordBatch]:
            counts = np.zeros(2 * len(begins) + 1, dtype=np.int64)  # gaps (even) and ranges (odd), in order
            for b in batches:
                for start in range(0, b.num_rows, 65536):
                    some = b.slice(start, 65536)
                    ids, (lo, hi, value) = some.column(0), (some.column(k).to_numpy() for k in (1, 2, 3))
                    of, first, last, node = pieces_of(lo, hi, value)
                    at = np.searchsorted(begins, node, side="right")  # ranges that begin at the node or before
                    inside = (at > 0) & (node <= ends[np.maximum(at, 1) - 1]) if len(ends) else np.zeros(len(node), dtype=bool)
                    slot = np.where(inside, 2 * at - 1, 2 * at)
                    counts += np.bincount(slot, minlength=len(counts))
                    own = np.flatnonzero(inside)
                    seg = of[own]
                    key = (last if end == "last" else first)[own]
                    yield pa.RecordBatch.from_arrays([pa.array(slot[own]), pa.nulls(len(own), pa.int64()), ids.take(pa.array(seg)), *[pa.array(x) for x in (node[own], key, lo[seg], hi[seg], value[seg])]], names)
            used = np.flatnonzero(counts)
            yield pa.RecordBatch.from_arrays([pa.array(used), pa.array(counts[used]), pa.nulls(len(used), pa.string()), *[pa.nulls(len(used), pa.int64())] * 5], names)

        names = ["slot", "n", "id", "node", "end", "lo", "hi", "value"]
        found = stored(segments.mapInArrow(reach, "slot long, n long, id string, node long, end long, lo long, hi long, value long"))
        counted = np.zeros(2 * len(begins) + 1, dtype=np.int64)
        for slot, n in found.filter("n IS NOT NULL").groupBy("slot").agg(F.sum("n")).collect():
            counted[slot] = n
        levels = depth(int(counted.sum()))
        read = counted.copy()
        read[0::2] = 0
        before = np.cumsum(counted) - counted
        part = (np.cumsum(read) - read) // layouts.BIN_ENTRIES  # whole ranges a task
        parts = int(part[-1]) + 1
        bounds = [(int(s),) for s in np.flatnonzero(np.diff(part)) + 1]

        def run(batches: Iterator[pa.RecordBatch], ranges: list = ranges, before: np.ndarray = before) -> Iterator[pa.RecordBatch]:
            for slot, whole in by_bin(batches, "slot"):
                yield from of_range(before[slot], ranges, whole)

        def of_range(begin: int, ranges: list, whole: dict[str, np.ndarray]) -> Iterator[pa.RecordBatch]:
            node, lo, hi, value = (whole[c] for c in ("node", "lo", "hi", "value"))
            place = begin + np.arange(len(node))
            rows = []
            for k, (_, _, q_lo, q_hi, v1, v2) in enumerate(queries):
                cuts = _slices(node, [(a, b) for a, b in ranges[k] if a <= node[-1] and b >= node[0]])
                if cuts:
                    at = np.concatenate([np.arange(a, b) for a, b in cuts])
                    pages_of = place[at]
                    hit = pages_of[(lo[at] <= q_hi) & (hi[at] >= q_lo) & (value[at] >= v1) & (value[at] <= v2)]
                    pages, skip = np.unique(pages_of // PAGE_ENTRIES), np.unique(hit // PAGE_ENTRIES)
                    ends = (int(hit[0]), int(hit[-1])) if len(hit) else (None, None)
                    rows.append((0, k, int(begin), len(hit), len(at), int((np.diff(hit) > 1).sum()) + 1 if len(hit) else 0, len(pages), len(skip), int(pages[0]), int(pages[-1]), *ends))
            if rows:
                yield pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(zip(*rows, strict=True), _PARTIAL, strict=True)], schema=_PARTIAL)

        kept = found.filter("n IS NULL").withColumn("part", bin_of(["slot"], bounds)).repartitionById(parts, F.col("part")).sortWithinPartitions("slot", "node", "end", "id")
        counts = joined_ranges(kept.select("slot", "node", "lo", "hi", "value"), run)
        base = [(0, k, i, kind, (len(probes[k][0]) if branch == 1 else len(probes[k][1])) * levels) for k, (i, kind, *_) in enumerate(queries)]
        frame = spark.createDataFrame(base, "scan int, query int, q_id int, q_type string, descents long")
        all_ = frame.join(F.broadcast(counts), ["scan", "query"], "left").fillna(0)
        made = cut(all_.select(F.lit(SPATIAL).alias("technique"), "q_type", "q_id", F.lit(branch).alias("branch"), *_COUNTS, (F.col("pages") + F.col("descents")).alias("cold_pages")))
        discard(counts)
        discard(found)
        out = made if out is None else out.unionByName(made)
    return out


MEASURES = (*_COUNTS, "cold_pages")


def average(measures: DataFrame, queries: int) -> DataFrame:
    """Means over ``queries`` queries of each type."""
    per = measures.groupBy("technique", "q_type").agg(*[F.sum(c).alias(c) for c in MEASURES])
    return per.select("technique", "q_type", *[F.round(F.col(c) / queries, 4).alias(f"avg_{c}") for c in MEASURES])


def mix_pages(measures: DataFrame, name: str, layouts: tuple[str, ...]) -> DataFrame:
    """Measures of a mix: each branch of each query from the layout that reads the fewest pages there (of equal ones the first by name)."""
    own = measures.filter(F.col("technique").isin(list(layouts)))
    best = F.min(F.struct("pages", "technique", *[c for c in MEASURES if c != "pages"])).alias("m")
    return own.groupBy("q_type", "q_id", "branch").agg(best).select(F.lit(name).alias("technique"), "q_type", "q_id", "branch", *[F.col(f"m.{c}").alias(c) for c in MEASURES])


def storage(rel: DataFrame, mix: list[str]) -> DataFrame:
    """Entries and key components that a mix stores (two datasets a layout)."""
    parts = sum(2 * (len(LAYOUTS[n].order) + 1) for n in mix)
    valid = rel.filter("lo IS NOT NULL AND hi IS NOT NULL AND lo <= hi")
    return valid.agg((F.count(F.lit(1)) * 2 * len(mix)).alias("entries"), (F.count(F.lit(1)) * parts).alias("components"))
