"""Time ranges, periodic slots as bit sets, and the per-arc interval tree."""

from __future__ import annotations

import numpy as np
from pyspark.sql import Column
from pyspark.sql import functions as F

WEEK_US = 7 * 86400 * 1_000_000
#: 1970-01-01 is a Thursday; three days later in the cycle a week starts on Monday.
MONDAY_SHIFT_US = 3 * 86400 * 1_000_000
SLOTS = 64


def micros(ts: Column) -> Column:
    return F.unix_micros(ts)


def slot_of(ts: Column, k: int = SLOTS, period_us: int = WEEK_US, shift_us: int = MONDAY_SHIFT_US) -> Column:
    """Slot of a time: slots are period / k wide, half open. The product stays below 2**53 and the quotient's distance
    from the next whole number is over its rounding error, so the floor of the double quotient is exact."""
    return F.floor(F.pmod(micros(ts) + shift_us, F.lit(period_us)) * k / period_us).cast("int")


def full_mask(k: int) -> int:
    return -1 if k == 64 else (1 << k) - 1


def slots_of(t_in: Column, t_out: Column, k: int = SLOTS, period_us: int = WEEK_US, shift_us: int = MONDAY_SHIFT_US) -> Column:
    """Bit set of all slots that [t_in, t_out] touches; all of them from a whole period on."""
    a, b = slot_of(t_in, k, period_us, shift_us), slot_of(t_out, k, period_us, shift_us)
    length = micros(t_out) - micros(t_in)
    ones = lambda n: F.call_function("shiftrightunsigned", F.lit(-1).cast("long"), (F.lit(64) - n).cast("int"))  # noqa: E731  n in 1..64
    up = F.call_function("shiftleft", ones(b - a + 1), a)
    hole = F.call_function("shiftleft", ones(a - b - 1), b + 1)
    full = F.lit(full_mask(k)).cast("long")
    short = length * k <= period_us
    return (
        F.when(length >= period_us, full)
        .when((a == b) & ~short, full)
        .when(a <= b, up)
        .when(a == b + 1, full)
        .otherwise(full.bitwiseAND(F.bitwise_not(hole)))
    )


def weekday_mask(day: int, k: int = SLOTS) -> int:
    """All slots that overlap one day of the week (0 = Monday), as a signed 64-bit number."""
    lo, hi = day * k // 7, ((day + 1) * k - 1) // 7
    mask = sum(1 << s for s in range(lo, hi + 1))
    return mask - (1 << 64) if mask >= 1 << 63 else mask


class IntervalTree:
    """Closed intervals sorted by start, with the largest end of every subtree of an implicit balanced tree."""

    def __init__(self, start: np.ndarray, end: np.ndarray):
        self.order = np.lexsort((end, start))
        self.start, self.end = start[self.order], end[self.order]
        self.top = self.end.copy()
        self._build(0, len(start))

    def _build(self, lo: int, hi: int) -> int:
        if lo >= hi:
            return np.iinfo(np.int64).min
        mid = (lo + hi) // 2
        self.top[mid] = max(int(self.end[mid]), self._build(lo, mid), self._build(mid + 1, hi))
        return int(self.top[mid])

    def query(self, t0: int, t1: int) -> np.ndarray:
        """Places (in the input order) of the intervals that meet [t0, t1]."""
        out, stack = [], [(0, len(self.start))]
        while stack:
            lo, hi = stack.pop()
            if lo >= hi:
                continue
            mid = (lo + hi) // 2
            if self.top[mid] < t0:
                continue
            stack.append((lo, mid))
            if self.start[mid] <= t1:
                if self.end[mid] >= t0:
                    out.append(int(self.order[mid]))
                stack.append((mid + 1, hi))
        return np.array(sorted(out), np.int64)
