"""Aggregates that a monitor may use, as mergeable states.

A state is one or two columns, each merged by a built-in aggregate; an aggregate that grows (or shrinks)
with its window can be screened by the window of a pyramid that contains it.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column
from pyspark.sql import functions as F

_MERGE = {"sum": F.sum, "min": F.min, "max": F.max}


@dataclass(frozen=True)
class AggKind:
    """``parts``: (state column, how it merges).  ``grows``: +1 with the window, -1 shrinks, 0 neither."""

    name: str
    parts: tuple[tuple[str, str], ...]
    grows: int

    @property
    def columns(self) -> list[str]:
        return [c for c, _ in self.parts]

    @property
    def additive(self) -> bool:
        return self.parts[0][1] == "sum"

    def merge(self) -> list[Column]:
        return [_MERGE[how](c).alias(c) for c, how in self.parts]

    def init(self, measure: Column | None) -> list[Column]:
        """State columns of a bucket, from its rows."""
        if self.name == "count":
            return [F.count("*").alias("v")]
        if self.name == "sumsq":
            return [F.sum(measure * measure).alias("v")]
        return [_MERGE[how](measure).alias(c) for c, how in self.parts]

    def value(self) -> Column:
        """The aggregate, from the state columns."""
        return F.col("mx") - F.col("mn") if len(self.parts) == 2 else F.col(self.parts[0][0])


KINDS = {
    k.name: k
    for k in (
        AggKind("sum", (("v", "sum"),), 1),
        AggKind("count", (("v", "sum"),), 1),
        AggKind("sumsq", (("v", "sum"),), 1),
        AggKind("max", (("mx", "max"),), 1),
        AggKind("min", (("mn", "min"),), -1),
        AggKind("spread", (("mn", "min"), ("mx", "max")), 1),
        AggKind("negsum", (("v", "sum"),), -1),
        AggKind("signed_sum", (("v", "sum"),), 0),
    )
}


def check_supported(kind: AggKind, side: str) -> None:
    """Refuse a side of alarm that containment can't screen."""
    if side not in ("upper", "lower"):
        raise ValueError("an alarm domain has one side, upper or lower; use two monitors for two sides")
    if kind.grows != (1 if side == "upper" else -1):
        raise ValueError(f"{kind.name} with {side} alarms isn't monotone in its window; use the direct method")


def reaches(value: Column, threshold: Column, side: str, strict: bool = False) -> Column:
    if side == "upper":
        return value > threshold if strict else value >= threshold
    return value < threshold if strict else value <= threshold
