"""Sizes of sketches and samples. Numbers in, numbers out; no Spark.

A layout has ``b`` buffers of ``k`` elements and starts to sample when the
first buffer of level ``h`` appears. ``alpha`` is the tree's share of the rank
tolerance ``eps``; the rest goes to sampling, which may fail with probability
``delta``.
"""

from __future__ import annotations

import math
from dataclasses import asdict, dataclass
from fractions import Fraction
from functools import lru_cache

import numpy as np

PROFILES = ("guaranteed", "tabulated", "printed_leaves", "pairwise", "simulated")
MOST = 50


@dataclass(frozen=True)
class Layout:
    b: int
    k: int
    h: int
    alpha: float
    eps: float
    delta: float
    h_merge: int = 0
    profile: str = "guaranteed"

    @property
    def elements(self) -> int:
        return self.b * self.k

    @property
    def onset_n(self) -> int:
        """Input length at which sampling starts."""
        return leaves_closed(self.b, self.h)[0] * self.k

    def row(self) -> dict:
        return asdict(self) | {"elements": self.elements, "onset_n": self.onset_n}


def rational(phi) -> Fraction:
    """An exact rational; floats are read as printed, so 0.07 is 7/100."""
    return phi if isinstance(phi, Fraction) else Fraction(*phi) if isinstance(phi, tuple) else Fraction(str(phi))


def target_rank(phi, n: int) -> int:
    """The position of the phi-quantile among n, from 1: phi n rounded up, in integers."""
    f = rational(phi)
    return max(1, (f.numerator * n + f.denominator - 1) // f.denominator)


def rank_bounds(phi, eps, n: int) -> tuple[int, int]:
    f, e = rational(phi), rational(eps)
    low, high = f - e, f + e
    return max(1, -(-low.numerator * n // low.denominator)), min(n, -(-high.numerator * n // high.denominator))


# Sampling and tree conditions


def hoeffding_bound(ns, lam: float) -> float:
    """Chance that a sum of independent variables of ranges ``ns`` exceeds its mean by ``lam``."""
    return math.exp(-2 * lam * lam / sum(n * n for n in ns))


def sampling_failure(ns, eps: float, alpha: float) -> float:
    """Chance that one representative a block misplaces a rank by more than (1 - alpha) eps of the total."""
    total, squares = sum(ns), sum(n * n for n in ns)
    return min(1.0, 2 * math.exp(-2 * ((1 - alpha) * eps * total) ** 2 / squares))


def sampling_need(eps: float, delta: float, alpha: float) -> float:
    """The effective sample size that keeps sampling failure under delta."""
    return math.log(2 / delta) / (2 * ((1 - alpha) * eps) ** 2)


def effective_x(leaves_direct: int, leaves_step: int, k: int, top: int, leaves_top: int) -> float:
    """(sum of block sizes) squared over the sum of squares, when ``leaves_top`` leaves of the ``top``-th sampled level exist."""
    total = leaves_direct + sum(leaves_step * 2**i for i in range(1, top)) + leaves_top * 2**top
    squares = leaves_direct + leaves_step * (4**top - 4) / 3 + leaves_top * 4**top
    return k * total * total / squares


def min_x(leaves_direct: int, leaves_step: int, k: int, top: int) -> float:
    """The least of ``effective_x`` over ``leaves_top`` >= 0."""
    return k * (2**top - 1) / 4**top * (4 * leaves_direct + 8 / 3 * (2**top - 2) * leaves_step)


def sampling_ok(leaves_direct: int, leaves_step: int, k: int, eps: float, delta: float, alpha: float) -> bool:
    return min(leaves_direct, 8 / 3 * leaves_step) * k >= sampling_need(eps, delta, alpha)


def extra_height(leaves_direct: int, leaves_step: int) -> float:
    """The most that later levels add to the tree's term; never negative."""
    beta = leaves_direct / leaves_step
    return max(0.0, max((beta - 2) * (top - 2) / (beta + 2**top - 2) for top in range(1, 60)))


def tree_ok(h: int, c: float, k: int, eps: float, alpha: float, h_merge: int = 0) -> bool:
    return h + h_merge + 3 + c <= 2 * alpha * eps * k + 1e-9


def presample_ok(h: int, k: int, eps: float, h_merge: int = 0) -> bool:
    return h + h_merge + 1 <= 2 * eps * k + 1e-9


def mixed_nodes_x(totals, squares) -> float:
    """Nodes pooled: the effective size of all is at least the least of each ratio of squares."""
    return min(a * a / b for a, b in zip(totals, squares, strict=True))


def mixed_nodes_ok(totals, squares, eps: float, delta: float, alpha: float) -> bool:
    return mixed_nodes_x(totals, squares) >= sampling_need(eps, delta, alpha)


# Leaves


def leaves_closed(b: int, h: int) -> tuple[int, int]:
    """Leaves before the first level-h buffer under the lowest-level policy, and before each next level."""
    return math.comb(b + h - 1, h), math.comb(b + h - 2, h)


def leaves_printed(b: int, h: int) -> tuple[int, int]:
    """The same for onset one level lower, as published."""
    return math.comb(b + h - 2, h - 1), math.comb(b + h - 3, h - 1)


@dataclass
class Step:
    """State after a leaf: elements seen, tree term (certain rank error), sums of block sizes and their squares (both over k)."""

    n: int
    tree: float
    total: int
    squares: int
    buffers: int
    allocated: int
    level: int


def simulate(b: int, k: int, h: int | None, leaves: int, policy: str = "lowest", allocation: list[int] | None = None, top: int | None = None) -> list[Step]:
    """The collapse tree without data: one step a leaf, at most ``leaves``, or until ``top`` levels past the onset."""
    from rankstream.policy import choose

    full: list[tuple[int, int]] = []  # (weight, level)
    onset = collapses = heavy = total = squares = highest = 0
    allocated = 1 if allocation else b
    steps = []
    for leaf in range(leaves):
        while len(full) >= allocated:
            if allocation and allocated < b and leaf >= allocation[allocated]:
                allocated += 1
                break
            if len(full) < 2:
                allocated += 1
                break
            picked, level = choose(policy, [x[1] for x in full], b)
            if not picked:
                return steps
            weight = sum(full[i][0] for i in picked)
            full = [x for i, x in enumerate(full) if i not in picked] + [(weight, level)]
            collapses, heavy, highest = collapses + 1, heavy + weight, max(highest, level)
            if h is not None and level >= h + onset:
                onset += 1
                if top is not None and onset > top:
                    return steps
        r = 1 << onset
        full.append((r, onset))
        total, squares = total + r, squares + r * r
        tree = max((heavy - collapses - 1) / 2, 0) + max(w for w, _ in full) if collapses else 0.0
        steps.append(Step(total * k, tree, total, squares, len(full), allocated, highest))
    return steps


def leaf_counts(policy: str, b: int, h: int) -> tuple[int, int]:
    """Leaves before the first level-h buffer, and from there to the first of level h + 1, by simulation."""
    steps = simulate(b, 1, h, 2_000_000, policy, top=1)
    first = next((i for i, s in enumerate(steps) if s.level >= h), len(steps))
    return first, len(steps) - first


def alpha_window(steps: list[Step], k: int, eps: float, delta: float, h_merge: int = 0) -> tuple[float, float]:
    """The shares of eps that satisfy tree and sampling at every step after the onset; empty if low > high. Steps before it must hold by themselves.

    Each level of merging puts all weight through one more COLLAPSE, which adds half of it to the tree's term.
    """
    low, high = 0.0, 1.0
    for s in steps:
        tree = s.tree + h_merge * s.total / 2
        if s.squares == s.total:
            if tree > eps * s.n:
                return 1.0, 0.0
        else:
            low = max(low, tree / (eps * s.n))
            high = min(high, 1 - math.sqrt(math.log(2 / delta) * s.squares / (2 * k)) / (eps * s.total))
    return low, high


def simulated_ok(b: int, k: int, h: int, eps: float, delta: float, policy: str = "lowest", levels: int = 5, h_merge: int = 0) -> bool:
    low, high = alpha_window(simulate(b, k, h, 400_000, policy, top=levels), k, eps, delta, h_merge)
    return low <= high


# Solver


def _balanced_alpha(c1: float, c2: float) -> float:
    """Where c1 / (1 - a)^2 meets c2 / a."""
    low, high = 1e-9, 1 - 1e-9
    for _ in range(200):
        a = (low + high) / 2
        low, high = (a, high) if c2 / a > c1 / (1 - a) ** 2 else (low, a)
    return (low + high) / 2


def _solve_at(b: int, h: int, eps: float, delta: float, profile: str, h_merge: int) -> tuple[int, float]:
    if profile == "tabulated":
        direct, step, c = math.comb(b + h - 2, h - 1), math.comb(b + h - 3, h - 2), 1.0
        least = direct
    else:
        direct, step = leaves_printed(b, h) if profile == "printed_leaves" else leaves_closed(b, h)
        c, least = extra_height(direct, step), min(direct, 8 / 3 * step)
    c1 = math.log(2 / delta) / (2 * eps * eps * least)
    c2 = (h + h_merge + 3 + c) / (2 * eps)
    alpha = _balanced_alpha(c1, c2)
    k = math.ceil(c2 / alpha - 1e-9)
    if profile != "tabulated":
        k = max(k, math.ceil((h + h_merge + 1) / (2 * eps) - 1e-9))
    return k, alpha


@lru_cache(maxsize=4096)
def solve(eps: float, delta: float, p: int = 1, profile: str = "guaranteed", h_merge: int = 0) -> Layout:
    """The layout of least b k for p quantiles at once (the failure probability is split over them)."""
    if not 0 < eps < 1 or not 0 < delta < 1 or p < 1:
        raise ValueError("eps and delta must lie in (0, 1) and p be positive")
    if profile not in PROFILES:
        raise ValueError(f"profile must be one of {PROFILES}")
    delta = delta / p
    if profile == "pairwise":
        found = None
        for b in range(2, MOST + 1):
            k = max(math.ceil((b + 2 + h_merge) / eps), math.ceil(2 * math.log(2 / delta) / eps**2 / 2**b))
            if not found or b * k < found.elements:
                found = Layout(b, k, b - 1, 0.5, eps, delta, h_merge, profile)
        return found
    best = None
    for b in range(3 if profile == "tabulated" else 2, MOST + 1):
        for h in range(3 if profile == "tabulated" else 2, MOST + 1):
            k, alpha = _solve_at(b, h, eps, delta, "guaranteed" if profile == "simulated" else profile, h_merge)
            if best is None or b * k < best.elements:
                best = Layout(b, k, h, alpha, eps, delta, h_merge, profile)
    if profile == "simulated":
        found = best
        for b in range(max(2, best.b - 1), best.b + 2):
            for h in range(max(2, best.h - 2), best.h + 2):
                low, high = 1, (found.elements - 1) // b
                if high < 1 or math.comb(b + h - 1, h) > 60_000 or not simulated_ok(b, high, h, eps, delta, h_merge=h_merge):
                    continue
                while low < high:
                    k = (low + high) // 2
                    low, high = (low, k) if simulated_ok(b, k, h, eps, delta, h_merge=h_merge) else (k + 1, high)
                lo, hi = alpha_window(simulate(b, high, h, 400_000, top=5), high, eps, delta, h_merge)
                found = Layout(b, high, h, (lo + hi) / 2, eps, delta, h_merge, profile)
        best = found
    return best


def parallel_solve(eps: float, delta: float, p: int = 1, profile: str = "guaranteed", h_merge: int = 2) -> Layout:
    """A layout whose tree has room for ``h_merge`` more levels of merging."""
    return solve(eps, delta, p, profile, h_merge)


def merge_height(arrivals: int, buffers: int = 64) -> int:
    """Levels that a merger of so many buffers adds for so many arrivals."""
    height = 1
    while math.comb(buffers + height - 1, height) < arrivals:
        height += 1
    return height


def grid_layout(eps: float, delta: float, profile: str = "guaranteed", h_merge: int = 0) -> Layout:
    """For any number of quantiles: a grid of 1/eps quantiles, each within eps/2."""
    return solve(eps / 2, delta, math.ceil(1 / eps - 1e-9), profile, h_merge)


def choose_mode(p: int | None, eps: float, delta: float) -> str:
    """``grid`` if p is unknown or so large that the grid is smaller, else ``direct``."""
    return "grid" if p is None or solve(eps, delta, p).elements > grid_layout(eps, delta).elements else "direct"


# Baselines' sizes


def reservoir_size(eps: float, delta: float) -> int:
    return math.ceil(math.log(2 / delta) / (2 * eps * eps))


#: Trees of so many leaves are followed leaf by leaf; larger ones by their closed form, which bounds them at any size.
FOLLOWED = 12_000


@lru_cache(maxsize=128)
def tree_curve(b: int, policy: str) -> np.ndarray:
    """The tree's term after 1, 2, ... leaves of weight 1, up to ``FOLLOWED`` or to the policy's end."""
    return np.array([s.tree for s in simulate(b, 1, None, FOLLOWED, policy)])


def tree_term(b: int, leaves: int, policy: str = "lowest") -> float:
    """The certain rank error of that many leaves of weight 1 through b buffers; infinite if the policy cannot take them."""
    if policy == "onelevel":
        # Half of the buffers at a time, each time once.
        half = b // 2
        if b % 2 or leaves > half * half:
            return math.inf
        return 0.0 if leaves <= max(2, half) else (leaves - -(-leaves // half) - 1) / 2 + max(2, half)
    curve = tree_curve(b, policy)
    if leaves <= len(curve):
        return float(curve[leaves - 1])
    if policy == "pairwise":
        # Full pairs all the way up: each leaf once a level, and a heaviest child of at most all.
        return math.inf if leaves > 2 ** (b - 1) else leaves * (leaves.bit_length() - 1) / 2 + leaves
    height = 1
    while leaves_closed(b, height)[0] < leaves:
        height += 1
    return leaves * (height + 1) / 2


@lru_cache(maxsize=4096)
def known_n_det(n: int, eps: float, policy: str = "lowest") -> tuple[int, int]:
    """(b, k) of least b k whose tree stays within eps n for n elements, r = 1 throughout."""
    best = None
    most = 30 if policy == "lowest" else 60 if policy == "pairwise" else 2 * math.isqrt(int(eps * n) + 1) + 30
    for b in range(2, most + 1, 2 if policy == "onelevel" else 1):
        low, high = 1, n
        if best:
            high = (best[0] * best[1] - 1) // b
            if high < 1:
                break

        def fits(k, b=b):
            return tree_term(b, -(-n // k), policy) <= eps * n

        if not fits(high):
            continue
        while low < high:
            k = (low + high) // 2
            low, high = (low, k) if fits(k) else (k + 1, high)
        best = (b, high)
    return best or (2, n)


@lru_cache(maxsize=512)
def known_n_random(n: int, eps: float, delta: float) -> tuple[int, int, int, float]:
    """(b, k, block length, alpha) for n elements: a uniform sample, one a block, then the lowest-level tree; without a sample where that is smaller."""
    best = (*known_n_det(n, eps), 1, 1.0)
    for percent in range(30, 92, 2):
        alpha = percent / 100
        r = n // math.ceil(sampling_need(eps, delta, alpha))
        if r < 2:
            break
        b, k = known_n_det(-(-n // r), alpha * eps)
        if b * k < best[0] * best[1]:
            best = (b, k, r, alpha)
    return best


def space_curve(ns, eps: float, delta: float, profile: str = "tabulated") -> list[dict]:
    """Elements needed by input length: this method, known-length and reservoir."""
    new, res = solve(eps, delta, 1, profile).elements, reservoir_size(eps, delta)
    out = []
    for n in ns:
        b, k, _, _ = known_n_random(int(n), eps, delta)
        out.append({"n": int(n), "unknown_n": new, "known_n": min(b * k, int(n)), "reservoir": min(res, int(n))})
    return out


# Extreme quantiles


def kl_divergence(p: float, q: float) -> float:
    """Of Bernoulli p from Bernoulli q, in bits."""
    def part(a, b):
        return 0.0 if a == 0 else math.inf if b == 0 else a * math.log2(a / b)

    return part(p, q) + part(1 - p, 1 - q)


def stein_failure(p: float, q: float, s: int) -> float:
    return 2.0 ** (-s * kl_divergence(p, q))


def likelihood_choice(ones: int, n: int, p1: float, p2: float) -> float:
    """Of two Bernoulli parameters the one under which the draws are likelier."""
    like = lambda p: ones * math.log(p) + (n - ones) * math.log(1 - p)
    return p1 if like(p1) >= like(p2) else p2


def tail_closed_form(phi: float, eps: float, delta: float) -> tuple[int, int]:
    """(sample, kept) by the published closed form, which stands for eps close to phi."""
    s = math.ceil((math.log2(1 / delta) + 1) / eps)
    return s, max(1, math.ceil(phi * s - 1e-9))


def _least(ok, start: int = 1) -> int:
    high = start
    while not ok(high):
        high *= 2
    low = high // 2 + 1 if high > start else start
    while low < high:
        mid = (low + high) // 2
        low, high = (low, mid) if ok(mid) else (mid + 1, high)
    return high


def tail_kl(phi: float, eps: float, delta: float) -> tuple[int, int]:
    """(sample, kept): the least sample whose two large-deviation bounds sum to delta at most."""
    low = max(phi - eps, 0.0)
    s = _least(lambda n: stein_failure(phi, low, n) + stein_failure(phi, phi + eps, n) <= delta)
    return s, max(1, math.ceil(phi * s - 1e-9))


def tail_failure(phi: float, eps: float, s: int, k: int) -> float:
    """Exact chance that the k-th least of s draws has a rank outside phi +- eps."""
    low, high = max(phi - eps, 0.0), min(phi + eps, 1.0)

    def below(p, upto):  # P(Binomial(s, p) <= upto)
        if p <= 0:
            return 1.0
        if p >= 1:
            return float(upto >= s)
        i = np.arange(0, upto + 1)
        logs = math.lgamma(s + 1) - np.array([math.lgamma(x + 1) + math.lgamma(s - x + 1) for x in i]) + i * math.log(p) + (s - i) * math.log1p(-p)
        top = logs.max() if len(logs) else 0.0
        return float(min(1.0, math.exp(top) * np.exp(logs - top).sum())) if len(logs) else 0.0

    return max(0.0, 1 - below(low, k - 1)) + below(high, k - 1)


def tail_binomial(phi: float, eps: float, delta: float) -> tuple[int, int]:
    """(sample, kept): about the least sample whose exact failure is at most delta."""
    kept = lambda s: max(1, math.ceil(phi * s - 1e-9))
    s = _least(lambda n: tail_failure(phi, eps, n, kept(n)) <= delta)
    return s, kept(s)


TAIL_SIZINGS = {"closed_form": tail_closed_form, "kl": tail_kl, "binomial": tail_binomial}
