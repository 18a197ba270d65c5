"""A monitor: which aggregate, over which window lengths, alarms on which side."""

from __future__ import annotations

from dataclasses import dataclass

from spanwatch.functions.aggregates import KINDS, AggKind, check_supported


@dataclass(frozen=True)
class MonitorSpec:
    """``n``: units of the series (windows must fit); ``keys``: columns that tell series apart."""

    agg: str
    windows: tuple[int, ...]
    n: int
    side: str = "upper"
    strict: bool = False
    keys: tuple[str, ...] = ()

    def __post_init__(self):
        object.__setattr__(self, "windows", tuple(sorted(set(self.windows))))
        if not self.windows or self.windows[0] < 1:
            raise ValueError("window lengths are positive")

    @property
    def kind(self) -> AggKind:
        return KINDS[self.agg]

    def check(self) -> None:
        check_supported(self.kind, self.side)
