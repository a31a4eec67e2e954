"""Buffers that are allocated as the input grows, under a user's limits on memory."""

from __future__ import annotations

import math
from dataclasses import dataclass

from rankstream.sizing import Layout, alpha_window, leaves_closed, simulate


@dataclass(frozen=True)
class AllocationSchedule:
    """``leaves[i]``: leaves that exist before buffer i + 1 may be allocated; the first is 0."""

    leaves: tuple[int, ...]
    k: int
    h: int
    alpha: float = 0.5

    @property
    def b(self) -> int:
        return len(self.leaves)

    def layout(self, eps: float, delta: float) -> Layout:
        return Layout(self.b, self.k, self.h, self.alpha, eps, delta)

    def memory_at(self, n: int) -> int:
        """Elements allocated at most after n elements."""
        done = n // self.k
        return self.k * max(1, sum(x <= done for x in self.leaves))


def steps_of(s: AllocationSchedule, levels: int = 3):
    return simulate(s.b, s.k, s.h, sum(leaves_closed(s.b, s.h)) + (levels + 1) * leaves_closed(s.b, s.h)[1], allocation=list(s.leaves), top=levels)


def is_valid(s: AllocationSchedule, eps: float, delta: float) -> tuple[bool, int | None]:
    """(whether the guarantee holds at every prefix, elements at the first prefix where it fails)."""
    steps = steps_of(s)
    low, high = alpha_window(steps, s.k, eps, delta)
    if low <= high:
        return True, None
    for i in range(1, len(steps) + 1):
        low, high = alpha_window(steps[i - 1 : i], s.k, eps, delta)
        if low > high:
            return False, steps[i - 1].n
    return False, steps[-1].n  # no single prefix fails, but no one share of eps serves all


def _allocation(limits: list[tuple[float, int]], k: int) -> tuple[int, ...] | None:
    out: list[int] = []
    for upto_before, allowed in zip([0.0, *[n for n, _ in limits]], [e for _, e in limits], strict=False):
        first = 0 if not upto_before else math.floor(upto_before / k) + 1
        while (len(out) + 1) * k <= allowed:
            out.append(max(first, out[-1] + 1 if out else 0))
    return tuple(out) if len(out) >= 2 and out[0] == 0 else None


def fit(limits: list[tuple[float, int]], eps: float, delta: float, step: int = 10, heights: range = range(2, 10)) -> AllocationSchedule | None:
    """The first schedule, by growing k, that keeps within limits of (elements read up to, elements held) and is valid; None if none is."""
    most = max(e for _, e in limits)
    for k in range(max(step, math.ceil(2 / eps / 2)), most // 2 + 1, step):
        leaves = _allocation(limits, k)
        if not leaves:
            continue
        for h in heights:
            if h + 1 > 2 * eps * k or math.comb(len(leaves) + h - 1, h) > 30_000:
                break
            s = AllocationSchedule(leaves, k, h)
            low, high = alpha_window(steps_of(s), k, eps, delta)
            if low <= high:
                return AllocationSchedule(leaves, k, h, (low + high) / 2)
    return None


def choose(objective: str, eps: float, delta: float, limits: list[tuple[float, int]] | None = None) -> AllocationSchedule | None:
    """``peak``: least memory at the end, all buffers at once. ``near_known``: within twice the known-length sizes. ``limits``: the user's."""
    from rankstream.sizing import known_n_random, solve

    if objective == "peak":
        got = solve(eps, delta)
        return AllocationSchedule(tuple([0] * got.b), got.k, got.h, got.alpha)
    if objective == "near_known":
        limits = []
        for n in (1_000, 10_000, 100_000, 1_000_000):
            b, k, _, _ = known_n_random(n, eps, delta)
            limits.append((float(n), 2 * b * k))
        limits.append((math.inf, 2 * limits[-1][1]))
    return fit(limits or [], eps, delta)
