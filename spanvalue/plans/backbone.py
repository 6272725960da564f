"""The virtual binary tree: fork nodes, root paths and levels, as columns and as integers.

A span is registered at the node of its closed range that has the most trailing zero bits.
The highest bit in which ``lo - 1`` and ``hi`` differ gives that node without
walking down from a root, so registration is a few bit operations inside whole-stage code,
and raising the root later never moves a row.
"""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F


def fork(lo: int, hi: int) -> int:
    """Fork node of a span, on the driver."""
    spread = (lo - 1) ^ hi
    return hi & ~((1 << (spread.bit_length() - 1)) - 1)


def fork_by_descent(lo: int, hi: int, height: int) -> int:
    """Reference: walk from the root until the node lies in the span."""
    node, step = 1 << (height - 1), 1 << (height - 1)
    while not lo <= node <= hi:
        step >>= 1
        node += step if node < lo else -step
    return node


def path(point: int, height: int) -> list[int]:
    """Nodes from the root down to ``point``, both included."""
    found = []
    for level in range(height - 1, -1, -1):
        node = (point >> (level + 1) << (level + 1)) | (1 << level)
        found.append(node)
        if node == point:
            break
    return found


def fork_node(lo: Column, hi: Column) -> Column:
    """Fork node as a native expression, in which each bound stands once but for the last step: the
    length of ``(lo - 1) ^ hi`` in binary tells how many low bits of ``hi`` to clear."""
    bits = F.length(F.bin((lo - 1).bitwiseXOR(hi)))
    return hi.bitwiseAND(F.call_function("shiftleft", F.lit(-1).cast("long"), bits - 1))


def root_path(point: Column, height: int) -> Column:
    """Array of the nodes on the way from the root to ``point``."""
    nodes = [
        F.when(F.shiftleft(F.shiftrightunsigned(point, k), k) == point, F.lit(None)).otherwise(F.shiftleft(F.shiftrightunsigned(point, k + 1), k + 1).bitwiseOR(F.lit(1 << k)))
        if k
        else point.bitwiseOR(F.lit(1))
        for k in range(height - 1, -1, -1)
    ]
    below = F.filter(F.array(*nodes), lambda n: n.isNotNull() & (n.bitwiseAND(-n) > point.bitwiseAND(-point)))
    return F.concat(below, F.array(point))


def level(node: Column) -> Column:
    """Height of a node above the leaves."""
    return F.bit_count(node.bitwiseAND(-node) - 1)
