"""Combined queries on a span and a value."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column
from pyspark.sql import functions as F

#: value stabbing, value interval, range stabbing, range interval; one side undefined: value only, interval only.
TYPES = ("VS", "VI", "RS", "RI", "V", "I")


@dataclass(frozen=True)
class CombinedQuery:
    """Spans that meet [q_lo, q_hi] with a value in [v1, v2]; None leaves a side open."""

    q_lo: int | None = None
    q_hi: int | None = None
    v1: int | str | None = None
    v2: int | str | None = None

    def __post_init__(self) -> None:
        if (self.q_lo is None) != (self.q_hi is None) or (self.v1 is None) != (self.v2 is None):
            raise ValueError("give both ends of a side, or none")
        if self.q_lo is not None and self.q_lo > self.q_hi:
            raise ValueError("the query span ends before it starts")
        if self.q_lo is None and self.v1 is None:
            raise ValueError("a query needs a span or a value")

    @property
    def kind(self) -> str:
        if self.v1 is None:
            return "I"
        if self.q_lo is None:
            return "V"
        return ("V" if self.v1 == self.v2 else "R") + ("S" if self.q_lo == self.q_hi else "I")

    def value_predicate(self, value: str = "value") -> Column:
        if self.v1 is None:
            return F.lit(True)
        c = F.col(value)
        return c == self.v1 if self.v1 == self.v2 else c.between(self.v1, self.v2)

    def predicate(self, lo: str = "lo", hi: str = "hi", value: str = "value") -> Column:
        """The plain condition: what every technique must return."""
        c = self.value_predicate(value)
        return c if self.q_lo is None else c & (F.col(lo) <= self.q_hi) & (F.col(hi) >= self.q_lo)
