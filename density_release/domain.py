"""Public domain of a release: grid and time slices, fixed before any data is read."""

from __future__ import annotations

import hashlib
from dataclasses import dataclass

from pyspark.sql import Column
from pyspark.sql import functions as F

SPAN = 1_000_000


def epoch_micros(name: str) -> str:
    """SQL for microseconds since 1970 of a zone-less timestamp, whatever the session's zone."""
    day = f"datediff(cast({name} AS DATE), DATE'1970-01-01')"
    return f"((cast({day} AS BIGINT) * 86400 + hour({name}) * 3600 + minute({name}) * 60) * 1000000 + cast(extract(SECOND FROM {name}) * 1000000 AS BIGINT))"


@dataclass(frozen=True)
class EqualSlices:
    """Slices of equal width from a public start, in microseconds."""

    start_us: int
    width_us: int

    def sql(self, name: str) -> str:
        return f"cast(floor(({epoch_micros(name)} - {self.start_us}) / {self.width_us}) AS INT)"


@dataclass(frozen=True)
class Months:
    """Calendar months counted from a public year and month."""

    year: int
    month: int

    def sql(self, name: str) -> str:
        return f"((year({name}) - {self.year}) * 12 + month({name}) - {self.month})"


@dataclass(frozen=True)
class HourOfDay:
    """Hour of the day, all days together."""

    def sql(self, name: str) -> str:
        return f"hour({name})"


def time_slice(name: str, spec: EqualSlices | Months | HourOfDay) -> Column:
    """Slice number of a timestamp column."""
    return F.expr(spec.sql(name))


@dataclass(frozen=True)
class DensityDomain:
    """H x Q cells over the public plane [0, span) x [0, span) of integer micro-units, and T slices."""

    name: str
    H: int
    Q: int
    T: int
    x_span: int = SPAN
    y_span: int = SPAN

    @property
    def cells(self) -> int:
        return self.H * self.Q

    def fingerprint(self) -> str:
        return hashlib.sha256(repr(self).encode()).hexdigest()[:16]
