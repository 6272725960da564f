"""Space-filling curves over two integer coordinates, and the run lists of rectangles.

The first coordinate takes the higher bit of each pair. Coordinates start at 0 and share a
width of up to 31 bits. Z keys are native expressions; Hilbert keys are
an Arrow-batched numpy loop over bits, with a native fold as reference.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import Column
from pyspark.sql import functions as F


def _spread(c: Column) -> Column:
    """Bits to every other place: the binary digits read as digits to the base of four. The coordinate stands once."""
    return F.conv(F.bin(c), 4, 10).cast("long")


def _gather(key: Column, high: bool) -> Column:
    """The bits at the higher or lower place of each pair: base-four digits back to binary ones."""
    return F.conv(F.translate(F.conv(key.cast("string"), 10, 4), "0123", "0011" if high else "0101"), 2, 10).cast("long")


def zorder(x: Column, y: Column) -> Column:
    """Z key, native; coordinates are not negative and have 31 bits at most."""
    return F.shiftleft(_spread(x.cast("long")), 1).bitwiseOR(_spread(y.cast("long")))


def un_zorder(key: Column) -> tuple[Column, Column]:
    return _gather(key, True), _gather(key, False)


def z_int(x: int, y: int) -> int:
    key = 0
    for k in range(max(x, y).bit_length()):
        key |= ((x >> k & 1) << (2 * k + 1)) | ((y >> k & 1) << (2 * k))
    return key


def hilbert_array(x: np.ndarray, y: np.ndarray, bits: int) -> np.ndarray:
    """Hilbert keys of arrays."""
    x, y = x.astype(np.int64), y.astype(np.int64)
    key, last = np.zeros(len(x), dtype=np.int64), (1 << bits) - 1
    for k in range(bits - 1, -1, -1):
        rx, ry = x >> k & 1, y >> k & 1
        key = (key << 2) | ((3 * rx) ^ ry)
        turn = ry == 0
        flip = turn & (rx == 1)
        x, y = np.where(flip, last - x, x), np.where(flip, last - y, y)
        x, y = np.where(turn, y, x), np.where(turn, x, y)
    return key


def un_hilbert_array(key: np.ndarray, bits: int) -> tuple[np.ndarray, np.ndarray]:
    x, y = np.zeros(len(key), dtype=np.int64), np.zeros(len(key), dtype=np.int64)
    for k in range(bits):
        pair = key >> (2 * k) & 3
        rx = pair >> 1
        ry = (pair ^ rx) & 1
        side = (1 << k) - 1
        turn = ry == 0
        flip = turn & (rx == 1)
        x, y = np.where(flip, side - x, x), np.where(flip, side - y, y)
        x, y = np.where(turn, y, x), np.where(turn, x, y)
        x, y = x + (rx << k), y + (ry << k)
    return x, y


def hilbert(x: Column, y: Column, bits: int) -> Column:
    """Hilbert key by Arrow batches."""

    @F.pandas_udf("long")
    def key(parts: Iterator[tuple[pd.Series, pd.Series]]) -> Iterator[pd.Series]:
        for a, b in parts:
            yield pd.Series(hilbert_array(a.to_numpy(), b.to_numpy(), bits))

    return key(x, y)


def hilbert_native(x: Column, y: Column, bits: int) -> Column:
    """The same key as a fold over bits, without Python."""
    last = F.lit((1 << bits) - 1).cast("long")
    start = F.struct(x.cast("long").alias("x"), y.cast("long").alias("y"), F.lit(0).cast("long").alias("d"))

    def step(s: Column, k: Column) -> Column:
        bit = F.call_function("shiftleft", F.lit(1).cast("long"), k)
        rx = (s["x"].bitwiseAND(bit) > 0).cast("long")
        ry = (s["y"].bitwiseAND(bit) > 0).cast("long")
        fx = F.when((ry == 0) & (rx == 1), last - s["x"]).otherwise(s["x"])
        fy = F.when((ry == 0) & (rx == 1), last - s["y"]).otherwise(s["y"])
        return F.struct(F.when(ry == 0, fy).otherwise(fx).alias("x"), F.when(ry == 0, fx).otherwise(fy).alias("y"), (s["d"] * 4 + (rx * 3).bitwiseXOR(ry)).alias("d"))

    return F.aggregate(F.array(*[F.lit(k) for k in range(bits - 1, -1, -1)]), start, step, lambda s: s["d"])


def un_hilbert(key: Column, bits: int) -> Column:
    """Struct (x, y) of a Hilbert key, by Arrow batches."""

    @F.pandas_udf("x long, y long")
    def point(parts: Iterator[pd.Series]) -> Iterator[pd.DataFrame]:
        for k in parts:
            x, y = un_hilbert_array(k.to_numpy(), bits)
            yield pd.DataFrame({"x": x, "y": y})

    return point(key)


def curve_key(x: Column, y: Column, bits: int, curve: str) -> Column:
    return zorder(x, y) if curve == "z" else hilbert(x, y, bits)


def _corners(squares: list[tuple[int, int, int]], bits: int, curve: str) -> list[int]:
    """Keys of the least corners of squares."""
    if curve == "z":
        return [z_int(x, y) for x, y, _ in squares]
    at = np.array(squares, dtype=np.int64).reshape(-1, 3)
    return hilbert_array(at[:, 0], at[:, 1], bits).tolist()


def rect_runs(x1: int, x2: int, y1: int, y2: int, bits: int, curve: str = "z", max_runs: int | None = None) -> list[tuple[int, int]]:
    """Runs of curve keys of the closed rectangle, maximal and in order.

    An aligned square covers one stretch of either curve, so the rectangle is split into the
    largest such squares. With ``max_runs`` splitting stops early and the runs cover a superset.
    """
    if x1 > x2 or y1 > y2:
        return []
    whole: list[tuple[int, int, int]] = []
    part = [(0, 0, bits)]
    while part:
        split: list[tuple[int, int, int]] = []
        for x, y, k in part:
            side = 1 << (k - 1)
            for cx, cy in ((x, y), (x + side, y), (x, y + side), (x + side, y + side)):
                ex, ey = cx + side - 1, cy + side - 1
                if cx > x2 or ex < x1 or cy > y2 or ey < y1:
                    continue
                inside = x1 <= cx and ex <= x2 and y1 <= cy and ey <= y2
                (whole if inside else split).append((cx, cy, k - 1))
        part = split
        if max_runs is not None and len(whole) + len(part) > max_runs:
            whole += part
            break
    out: list[tuple[int, int]] = []
    for start, size in sorted((c >> (2 * k) << (2 * k), 1 << (2 * k)) for c, (_, _, k) in zip(_corners(whole, bits, curve), whole, strict=True)):
        if out and out[-1][1] + 1 == start:
            out[-1] = (out[-1][0], start + size - 1)
        else:
            out.append((start, start + size - 1))
    if max_runs is not None and len(out) > max_runs:  # close the narrowest gaps
        gaps = sorted(range(len(out) - 1), key=lambda i: out[i + 1][0] - out[i][1])[: len(out) - max_runs]
        merged: list[tuple[int, int]] = []
        for i, run in enumerate(out):
            if i and i - 1 in set(gaps):
                merged[-1] = (merged[-1][0], run[1])
            else:
                merged.append(run)
        out = merged
    return out


@F.udtf(returnType="run int, first long, last long")
class RectRuns:
    """SQL table function: runs of a rectangle."""

    def eval(self, x1: int, x2: int, y1: int, y2: int, bits: int, curve: str, cap: int):
        for k, (a, b) in enumerate(rect_runs(x1, x2, y1, y2, bits, curve, cap or None)):
            yield k, a, b
