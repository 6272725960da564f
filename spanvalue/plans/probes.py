"""Query preparation: node sets of a query, on the driver or as columns for a batch."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .backbone import path, root_path


@dataclass(frozen=True)
class NodeSets:
    """Left nodes (may reach q_lo from below), right nodes (may start before q_hi), inner nodes [q_lo, q_hi]."""

    left: tuple[int, ...]
    right: tuple[int, ...]
    inner: tuple[int, int]

    @property
    def probes(self) -> int:
        return len(self.left) + len(self.right) + 1


def prepare(q_lo: int, q_hi: int, height: int) -> NodeSets:
    """Node sets by arithmetic alone: no row is read."""
    left = tuple(sorted(n for n in path(q_lo, height) if n < q_lo)) if 1 <= q_lo < 1 << height else ()
    right = tuple(sorted(n for n in path(q_hi, height) if n > q_hi)) if 1 <= q_hi < 1 << height else ()
    if q_lo >= 1 << height:  # beyond the domain: every node lies below
        left = tuple(sorted(path((1 << height) - 1, height)))
    return NodeSets(left, right, (q_lo, q_hi))


def prepare_batch(queries: DataFrame, height: int) -> DataFrame:
    """``queries`` (q_lo, q_hi, ...) plus arrays ``left_nodes`` and ``right_nodes``."""
    return queries.withColumns({
        "left_nodes": F.filter(root_path(F.col("q_lo"), height), lambda n: n < F.col("q_lo")),
        "right_nodes": F.filter(root_path(F.col("q_hi"), height), lambda n: n > F.col("q_hi")),
    })


def dyadic_cover(q_lo: int, q_hi: int) -> list[tuple[int, int]]:
    """Aligned blocks (level, prefix) that tile [q_lo, q_hi]; at most two a level."""
    out = []
    level = 0
    while q_lo <= q_hi:
        if q_lo & 1:
            out.append((level, q_lo))
            q_lo += 1
        if not q_hi & 1:
            out.append((level, q_hi))
            q_hi -= 1
        q_lo, q_hi, level = q_lo >> 1, q_hi >> 1, level + 1
    return out
