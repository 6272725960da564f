"""Inserts, deletes and growth of an index: appended runs, tombstones, compaction."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans.backbone import fork_node
from ..plans.domain import SpanDomain
from ..sources.layouts import file_count, write_sorted
from .search import SpanIndex


def register(delta: DataFrame) -> DataFrame:
    """New spans with their node; the node does not depend on the root, so no row moves when the domain grows."""
    return delta.withColumn("node", fork_node(F.col("lo"), F.col("hi")))


def insert(ix: SpanIndex, delta: DataFrame) -> SpanIndex:
    """The index with an appended run, registered the same way."""
    from ..sources.layouts import entries

    more = register(delta)
    trees = {n: {t: df.unionByName(ix.layouts[n].keyed(entries(more, t)).select(*df.columns)) for t, df in both.items()} for n, both in ix.trees.items()}
    return SpanIndex(ix.height, trees, ix.layouts)  # the run has no manifest, so files are pruned by footers alone until compaction


def delete(ix: SpanIndex, tombstones: DataFrame) -> SpanIndex:
    """The index without the ids of ``tombstones``, until compaction removes them for good."""
    trees = {n: {t: df.join(tombstones.select("id"), "id", "left_anti") for t, df in both.items()} for n, both in ix.trees.items()}
    return SpanIndex(ix.height, trees, ix.layouts)


def grow(ix: SpanIndex, domain: SpanDomain, top: int) -> tuple[SpanIndex, SpanDomain]:
    """A higher root, for bounds up to ``top``: metadata only. Curve coordinates beyond their bits stay at the end of the code, where a search looks for them, until compaction."""
    grown = domain.grown(top)
    return SpanIndex(grown.height, ix.trees, ix.layouts, ix.stored), grown


def compact(ix: SpanIndex, path: str) -> None:
    """Rewrite runs and tombstones into sorted datasets with manifests, in the coding of the index."""
    for name, both in ix.trees.items():
        layout = ix.layouts[name]
        for tree, df in both.items():
            write_sorted(df, layout.order, f"{path}/{name}/{tree}", file_count(df))
        next(iter(both.values())).sparkSession.createDataFrame([(layout.to_json(),)], "coding string").coalesce(1).write.mode("overwrite").parquet(f"{path}/{name}/coding")


def update_cost(mix: set[str], height: int, entries: int, fanout: int = 256) -> int:
    """Modelled page accesses of one insert: a descent of both trees of every layout."""
    depth, reach = 1, fanout
    while reach < entries:
        depth, reach = depth + 1, reach * fanout
    return 2 * len(mix) * depth
