"""The competing access methods. All give the same answer; what they read differs.

Composite orders, the value list and the id order are written datasets like the layouts (see
``sources.layouts``) and are probed through their manifests; packed rectangles and spatial
segments are built once and kept sorted by page or node.
"""

from __future__ import annotations

import math

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.curves import rect_runs, zorder
from ..plans.backbone import fork_node
from ..plans.probes import prepare
from ..plans.query import CombinedQuery
from ..plans.shared import discard
from ..sources.layouts import positions
from .search import SpanIndex, _any, _one_of, combined


def full_scan(rel: DataFrame, q: CombinedQuery) -> DataFrame:
    """Ground truth."""
    return rel.filter(q.predicate()).select("id")


def bounds_first(ix: SpanIndex, q: CombinedQuery) -> DataFrame:
    """Composite order (lower, upper, value): one range over the lower bound, the rest is residual."""
    return ix.narrowed("c_luv", "both", [(None, q.q_hi)]).filter(q.predicate()).select("id")


def value_first(ix: SpanIndex, q: CombinedQuery) -> DataFrame:
    """Composite order (value, lower, upper): per value one range over the lower bound."""
    return ix.narrowed("c_vlu", "both", [(q.v1, q.v2)]).filter(q.predicate()).select("id")


def value_list(ix: SpanIndex, q: CombinedQuery) -> DataFrame:
    """Ids of the value side alone, from the value order."""
    return ix.narrowed("by_value", "both", [(q.v1, q.v2)]).filter(q.value_predicate()).select("id")


def intersect_lists(ix: SpanIndex, q: CombinedQuery, layout: str = "nb") -> DataFrame:
    """Both single-attribute id lists in full, then their intersection."""
    return value_list(ix, q).join(combined(ix, CombinedQuery(q.q_lo, q.q_hi), layout), "id", "left_semi")


def value_then_span(ix: SpanIndex, q: CombinedQuery) -> DataFrame:
    """Value list first, then a lookup of each survivor's span in id order."""
    found = ix.scan("by_id", "both").select("id", "lo", "hi").join(value_list(ix, q), "id", "left_semi")
    return found.filter((F.col("lo") <= q.q_hi) & (F.col("hi") >= q.q_lo)).select("id")


def span_then_value(ix: SpanIndex, q: CombinedQuery, layout: str = "nb") -> DataFrame:
    """Span list first, then a lookup of each survivor's value in id order."""
    survivors = combined(ix, CombinedQuery(q.q_lo, q.q_hi), layout)
    return ix.scan("by_id", "both").select("id", "value").join(survivors, "id", "left_semi").filter(q.value_predicate()).select("id")


def slab_entries(n: int, leaf: int) -> int:
    """Entries of a slab of whole pages: about as many slabs as a slab has pages."""
    return leaf * math.isqrt(-(-max(1, n) // leaf) - 1) + leaf


def pack_rectangles(rel: DataFrame, leaf: int = 256) -> DataFrame:
    """The leaf pages of a packed tree of horizontal segments: id, value, lo, hi, pos, page.

    Sorted by middle into about as many slabs as a slab has pages, then within slabs by value.
    Both orders are total (they end with bounds and id) and no task holds a whole one.
    """
    segments = rel.filter("lo <= hi AND value IS NOT NULL").select("id", "value", "lo", "hi")
    slab = slab_entries(segments.count(), leaf)
    by_middle = positions(segments.withColumn("m", F.col("lo") + F.col("hi")), ["m", "value", "lo", "id"])
    slabs = by_middle.withColumn("slab", F.floor(F.col("pos") / slab)).drop("pos", "m")
    found = positions(slabs, ["slab", "value", "lo", "hi", "id"])
    discard(by_middle)
    out = found.withColumn("page", F.floor(F.col("pos") / leaf))
    out.stored_at = found.stored_at
    return out


def page_boxes(packed: DataFrame) -> DataFrame:
    """Least bounding boxes of the leaf pages."""
    return packed.groupBy("page").agg(F.min("lo").alias("x1"), F.max("hi").alias("x2"), F.min("value").alias("y1"), F.max("value").alias("y2"), F.count(F.lit(1)).alias("n"))


def directory(boxes: DataFrame, fanout: int = 256) -> DataFrame:
    """The level above: boxes of ``fanout`` pages each."""
    up = boxes.groupBy(F.floor(F.col("page") / fanout).alias("node"))
    return up.agg(F.min("x1").alias("x1"), F.max("x2").alias("x2"), F.min("y1").alias("y1"), F.max("y2").alias("y2"))


def _overlaps(q: CombinedQuery):
    return (F.col("x1") <= q.q_hi) & (F.col("x2") >= q.q_lo) & (F.col("y1") <= q.v2) & (F.col("y2") >= q.v1)


def packed_rectangles(packed: DataFrame, boxes: DataFrame, q: CombinedQuery, fanout: int = 256) -> DataFrame:
    """Descent: directory boxes that meet the query rectangle, pages below them that do, then their entries."""
    nodes = directory(boxes, fanout).filter(_overlaps(q)).select("node")
    met = boxes.withColumn("node", F.floor(F.col("page") / fanout)).join(nodes, "node", "left_semi").filter(_overlaps(q)).select("page")
    return packed.join(met, "page", "left_semi").filter(q.predicate()).select("id")


def segment_pieces(rel: DataFrame, step: int = 4, most: int = 3) -> DataFrame:
    """Segments cut at multiples of a power of two, into 2**most + 1 pieces at most; each piece as a span of Z keys, with its fork node in curve space.

    Columns id, lo, hi, value, first, last, node. Bounds and values have 31 bits at most and are not negative.
    """
    segments = rel.filter("lo <= hi AND value IS NOT NULL").select("id", "lo", "hi", "value", F.greatest(F.lit(step), F.length(F.bin(F.col("hi") - F.col("lo"))) - most).alias("step"))
    low, high = (F.call_function("shiftright", F.col(c), F.col("step")) for c in ("lo", "hi"))
    pieces = segments.select("*", F.explode(F.sequence(low, high)).alias("cell"))
    begin = F.call_function("shiftleft", F.col("cell"), F.col("step"))
    end = F.call_function("shiftleft", F.col("cell") + 1, F.col("step")) - 1
    spans = pieces.select("id", "lo", "hi", "value", (zorder(F.greatest("lo", begin), F.col("value")) + 1).alias("first"), (zorder(F.least("hi", end), F.col("value")) + 1).alias("last"))
    return spans.withColumn("node", fork_node(F.col("first"), F.col("last")))


def _spread(x: np.ndarray) -> np.ndarray:
    """Bits of 31-bit numbers to every other place."""
    for shift, mask in ((16, 0x0000FFFF0000FFFF), (8, 0x00FF00FF00FF00FF), (4, 0x0F0F0F0F0F0F0F0F), (2, 0x3333333333333333), (1, 0x5555555555555555)):
        x = (x | (x << shift)) & mask
    return x


def _filled(x: np.ndarray) -> np.ndarray:
    """All bits below the highest one set too."""
    for shift in (1, 2, 4, 8, 16, 32):
        x = x | (x >> shift)
    return x


def pieces_of(lo: np.ndarray, hi: np.ndarray, value: np.ndarray, step: int = 4, most: int = 3) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """``segment_pieces`` of arrays: number of the segment, first, last, node of each piece."""
    length = _filled(hi - lo)
    steps = np.full(len(lo), step, dtype=np.int64)
    for bits in range(step + most + 1, 64):  # as many bits as the length has, less ``most``
        steps[length >> (bits - 1) > 0] = bits - most
    low = lo >> steps
    n = (hi >> steps) - low + 1
    of = np.repeat(np.arange(len(lo)), n)
    cell = low[of] + np.arange(len(of)) - np.repeat(np.cumsum(n) - n, n)
    begin, end, y = cell << steps[of], ((cell + 1) << steps[of]) - 1, _spread(value)[of]
    first, last = ((_spread(x) << 1 | y) + 1 for x in (np.maximum(lo[of], begin), np.minimum(hi[of], end)))
    return of, first, last, last & ~(_filled((first - 1) ^ last) >> 1)


def rectangle_probes(q: CombinedQuery, bits: int, max_runs: int) -> tuple[set[int], list[tuple[int, int]]]:
    """Side nodes and inner node ranges of the query rectangle's runs on the curve: at most 2 h nodes and one range a run."""
    top = (1 << bits) - 1
    runs = [(a + 1, b + 1) for a, b in rect_runs(max(0, q.q_lo), min(top, q.q_hi), max(0, q.v1), min(top, q.v2), bits, "z", max_runs)]
    sides: set[int] = set()
    for a, b in runs:
        nodes = prepare(a, b, 2 * bits + 1)
        sides.update(nodes.left, nodes.right)
    return sides, runs


def spatial_segments(pieces: DataFrame, q: CombinedQuery, bits: int, max_runs: int = 32) -> DataFrame:
    """Query rectangle as runs of Z keys; every run is an intersection query on the pieces. Duplicates go. No join: nodes and ranges are literals."""
    sides, runs = rectangle_probes(q, bits, max_runs)
    reached = _one_of("node", sorted(sides)) | _any("node", runs)
    return pieces.filter(reached & q.predicate()).select("id").distinct()
