"""Order-preserving integer codes for values, as curve coordinates need them."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

#: Bits of a curve coordinate at most: two of them are one positive long.
MAX_BITS = 31


@dataclass(frozen=True)
class ValueCodec:
    """Codes ``(raw >> shift) - (low >> shift)``, held within [0, top].

    The code never decreases with the raw value, also outside the range it was fitted to, so
    a range of raw values always lies in the range of their codes; a lossy code needs the
    raw predicate as residual.
    """

    low: int = 0
    shift: int = 0
    top: int = (1 << MAX_BITS) - 1

    def encode(self, value: Column) -> Column:
        return F.greatest(F.lit(0).cast("long"), F.least(F.lit(self.top).cast("long"), F.shiftright(value, self.shift) - (self.low >> self.shift)))

    def code(self, raw: int) -> int:
        return max(0, min(self.top, (raw >> self.shift) - (self.low >> self.shift)))

    def bounds(self, v1: int, v2: int) -> tuple[int, int]:
        return self.code(v1), self.code(v2)


def fit(df: DataFrame, value: str = "value", bits: int = 25) -> ValueCodec:
    """One aggregate for the range; the shift makes it fit ``bits``."""
    return fit_range(*df.agg(F.min(value), F.max(value)).first(), bits)


def fit_range(low: int | None, high: int | None, bits: int) -> ValueCodec:
    if low is None:
        return ValueCodec()
    return ValueCodec(low, max(0, int(high - low).bit_length() - bits), (1 << bits) - 1)


def cents(c: Column) -> Column:
    return F.round(c * 100).cast("long")


def prefix_code(c: Column, size: int = 7) -> Column:
    """The first bytes of a string as an order-preserving number; ties need the residual."""
    return F.conv(F.rpad(F.hex(F.substring(c.cast("binary"), 1, size)), 2 * size, "0"), 16, 10).cast("long")


def dictionary(df: DataFrame, value: str = "value") -> DataFrame:
    """Dense ranks of the distinct values, by a prefix sum over value blocks rather than one sorted task."""
    distinct = df.select(value).where(F.col(value).isNotNull()).distinct().withColumn("block", F.substring(F.col(value), 1, 2))
    sizes = distinct.groupBy("block").agg(F.count(F.lit(1)).alias("n"))
    before = sizes.select("block", (F.sum("n").over(Window.orderBy("block")) - F.col("n")).alias("before"))
    return distinct.join(before, "block").select(value, (F.row_number().over(Window.partitionBy("block").orderBy(value)) + F.col("before")).cast("long").alias("code"))
