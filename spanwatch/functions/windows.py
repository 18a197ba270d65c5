"""Window lengths and the pyramid levels that hold them; driver-side integers only."""

from __future__ import annotations


def window_set(step: int, count: int) -> list[int]:
    return [step * (k + 1) for k in range(count)]


def window_range(lo: int, hi: int, step: int = 1) -> list[int]:
    return list(range(lo, hi + 1, step))


def half_exponent(w: int) -> int:
    """i with 2^(i-1) < w <= 2^i."""
    if w < 1:
        raise ValueError("a window has at least one unit")
    return (w - 1).bit_length()


def level_of(w: int) -> int:
    """Level whose windows (2^level long, every half of that) contain every window of length w."""
    return half_exponent(w) + 1


def levels_for(windows: list[int]) -> list[int]:
    return sorted({level_of(w) for w in windows})


def containing_window(start: int, w: int) -> tuple[int, int]:
    """(level, number) of the pyramid window that owns a window of length w at ``start``."""
    i = half_exponent(w)
    return i + 1, start >> i
