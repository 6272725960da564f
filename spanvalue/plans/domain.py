"""The integer domain of span bounds."""

from __future__ import annotations

import json
from dataclasses import asdict, dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


@dataclass(frozen=True)
class SpanDomain:
    """Bounds are ``(raw - base) // unit + 1`` and lie in [1, 2**height - 1]."""

    base: int = 0
    unit: int = 1
    height: int = 25

    @property
    def top(self) -> int:
        return (1 << self.height) - 1

    @property
    def root(self) -> int:
        return 1 << (self.height - 1)

    def encode(self, raw: int) -> int:
        return (raw - self.base) // self.unit + 1

    def grown(self, top: int) -> SpanDomain:
        """A higher root for larger bounds; registered rows keep their nodes."""
        return SpanDomain(self.base, self.unit, max(self.height, int(top).bit_length()))

    def to_json(self) -> str:
        return json.dumps(asdict(self))


def height_of(df: DataFrame, hi: str = "hi") -> DataFrame:
    """One row: top bound, height and root."""
    top = df.agg(F.coalesce(F.max(hi), F.lit(1)).alias("top"))
    return top.select(F.col("top").cast("long").alias("top"), F.length(F.regexp_replace(F.bin("top"), "^0+", "")).cast("long").alias("height"))


def infer(df: DataFrame, lo: str = "lo", hi: str = "hi", slack: int = 0) -> SpanDomain:
    """Domain of integer bounds from one aggregate; ``slack`` leaves room below the least bound."""
    row = df.agg(F.min(lo), F.max(hi)).first()
    base = min(0, (row[0] or 1) - 1 - slack)
    return SpanDomain(base, 1, max(1, int((row[1] or 1) - base).bit_length()))
