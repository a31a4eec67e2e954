"""The sketch kernel: buffers, their three operations, sealing and merging. Numpy only; no Spark.

Values live in numpy arrays of one type (numbers, or objects such as strings
and decimals). They are compared and copied, never averaged.
"""

from __future__ import annotations

from dataclasses import dataclass, field

import numpy as np

from rankstream.policy import choose, ready
from rankstream.sizing import target_rank


@dataclass
class Buffer:
    items: np.ndarray  # sorted
    weight: int
    level: int
    node: int = -1


def ordered(values: np.ndarray) -> np.ndarray:
    """Sorted ascending, NaN last."""
    return np.sort(values, kind="stable")


def weighted_merge(parts: list[tuple[np.ndarray, np.ndarray | int]]) -> tuple[np.ndarray, np.ndarray]:
    """(values in order, running weights) of several (items, weight) parts; weights per part or per item."""
    values = np.concatenate([p for p, _ in parts])
    weights = np.concatenate([np.broadcast_to(np.asarray(w, np.int64), (len(p),)) for p, w in parts])
    order = np.argsort(values, kind="stable")
    return values[order], np.cumsum(weights[order])


def collapse(buffers: list[Buffer], parity: bool, level: int) -> tuple[Buffer, bool]:
    """Merge full buffers into one whose weight is the sum: k picks at equal steps of the weighted sequence.

    The first pick is the middle of a step; an even weight has two middles and
    takes them in turn. Returns the new buffer and the next parity.
    """
    weight, k = sum(b.weight for b in buffers), len(buffers[0].items)
    values, running = weighted_merge([(b.items, b.weight) for b in buffers])
    middle = (weight + 1) // 2 if weight % 2 else weight // 2 + parity
    spots = np.searchsorted(running, np.arange(k, dtype=np.int64) * weight + middle, "left")
    return Buffer(values[spots], weight, level), parity ^ (weight % 2 == 0)


def output(parts: list[tuple[np.ndarray, np.ndarray | int]], phis) -> list:
    """Weighted quantiles over parts; None for each if there is no element."""
    parts = [p for p in parts if len(p[0])]
    if not parts:
        return [None for _ in phis]
    values, running = weighted_merge(parts)
    return [values[np.searchsorted(running, target_rank(phi, int(running[-1])), "left")] for phi in phis]


@dataclass
class Sketch:
    """One node's summary of a sequence of unknown length.

    ``onset``: level whose first appearance starts sampling (None: never).
    ``fixed``: a constant block length instead of the schedule.
    ``allocation``: leaves from which the i-th buffer may be used.
    """

    b: int
    k: int
    onset: int | None
    seed: int = 0
    policy: str = "lowest"
    fixed: int = 1
    allocation: list[int] | None = None
    alternate: bool = True
    trace: list[dict] | None = None
    tree: list[list] | None = None
    n: int = 0
    full: list[Buffer] = field(default_factory=list)
    step: int = 0
    parity: bool = False
    weight_sum: int = 0
    collapses: int = 0
    height: int = 0
    leaves: int = 0
    sample_total: int = 0
    sample_squares: int = 0
    comparisons: float = 0.0

    def __post_init__(self):
        self.rng = np.random.default_rng(self.seed)
        self.allocated = 1 if self.allocation else self.b
        self.filling: list[np.ndarray] = []
        self.filled = 0
        self.block = self.fixed
        self.open_seen, self.open_item = 0, None
        self.started = False

    # NEW

    def _room(self) -> None:
        """Called when an element waits and a buffer is to begin."""
        while ready(self.policy, [x.level for x in self.full], self.b) or len(self.full) >= self.allocated:
            if len(self.full) >= self.allocated and self.allocated < self.b and self.allocation and (self.leaves >= self.allocation[self.allocated] or len(self.full) < 2):
                self.allocated += 1
                continue
            places, level = choose(self.policy, [x.level for x in self.full], self.b)
            if not places:
                raise OverflowError("the policy's buffers are used up; size it for this many elements")
            self._collapse(places, level)
        self.block = self.fixed << self.step
        self.started = True

    def _collapse(self, places: list[int], level: int) -> None:
        picked = [self.full[i] for i in places]
        made, parity = collapse(picked, self.parity, level)
        if self.tree is not None:
            for x in picked:
                self.tree[x.node][1] = len(self.tree)
            made.node = len(self.tree)
            self.tree.append([made.node, -1, level, made.weight, False])
        self.parity = parity if self.alternate else False
        self.full = [x for i, x in enumerate(self.full) if i not in set(places)] + [made]
        self.collapses += 1
        self.weight_sum += made.weight
        self.height = max(self.height, level)
        self.comparisons += len(picked) * self.k * max(1.0, np.log2(len(picked)))
        if self.onset is not None and level >= self.onset + self.step:
            self.step += 1
        self._note()

    def _note(self) -> None:
        if self.trace is not None:
            self.trace.append({"n": self.n, "buffers": self.allocated, "elements": self.allocated * self.k, "block_len": self.block, "collapses": self.collapses})

    def update(self, values: np.ndarray) -> None:
        """Feed elements in their order of arrival; batch edges have no effect on block edges."""
        at, size = 0, len(values)
        while at < size:
            if not self.started:
                self._room()
            r = self.block
            if self.open_seen:  # finish the block left open: a reservoir of one
                take = min(r - self.open_seen, size - at)
                total = self.open_seen + take
                if self.rng.integers(total) >= self.open_seen:
                    self.open_item = values[at + self.rng.integers(take)]
                self.open_seen, self.n, at = total, self.n + take, at + take
                if total == r:
                    self._keep(np.array([self.open_item], values.dtype))
                    self.open_seen, self.open_item = 0, None
                continue
            whole = min((size - at) // r, self.k - self.filled)
            if whole:
                part = values[at : at + whole * r]
                if r > 1:
                    part = part[np.arange(whole) * r + self.rng.integers(0, r, whole)]
                self.n, at = self.n + whole * r, at + whole * r
                self._keep(part)
            elif self.filled < self.k:
                take = size - at
                self.open_item = values[at + self.rng.integers(take)]
                self.open_seen, self.n, at = take, self.n + take, size

    def _keep(self, part: np.ndarray) -> None:
        self.filling.append(part)
        self.filled += len(part)
        self.sample_total += len(part) * self.block
        self.sample_squares += len(part) * self.block**2
        if self.filled == self.k:
            self.full.append(Buffer(ordered(np.concatenate(self.filling)), self.block, self.step))
            if self.tree is not None:
                self.full[-1].node = len(self.tree)
                self.tree.append([self.full[-1].node, -1, self.step, self.block, True])
            self.comparisons += self.k * np.log2(max(self.k, 2))
            self.leaves += 1
            self.filling, self.filled, self.started = [], 0, False
            self._note()

    def tree_rows(self) -> list[tuple]:
        """(node, parent, level, weight, leaf) of the collapse tree so far, if it is traced; the root is -1."""
        return [tuple(x) for x in self.tree or []]

    # OUTPUT

    def parts(self) -> list[tuple[np.ndarray, np.ndarray | int]]:
        """Everything held, with weights that sum to n. Does not alter the sketch."""
        out = [(x.items, x.weight) for x in self.full]
        if self.filled:
            out.append((np.concatenate(self.filling), self.block))
        if self.open_seen:
            like = self.full[0].items if self.full else self.filling[0] if self.filling else None
            out.append((np.array([self.open_item], None if like is None else like.dtype), self.open_seen))
        return out

    def quantiles(self, phis) -> list:
        return output(self.parts(), phis)

    def rank(self, value) -> int:
        """Estimated number of elements at most ``value``."""
        return sum(int((np.broadcast_to(np.asarray(w), (len(p),))[p <= value]).sum()) for p, w in self.parts())

    def certificate(self) -> float:
        """Certain bound on the rank error against the sampled sequence."""
        if not self.collapses:
            return 0.0
        return max((self.weight_sum - self.collapses - 1) / 2, 0) + max(x.weight for x in self.full)

    # sealing for a merger

    def seal(self) -> Sealed:
        """At most one full and one partial buffer, and the open block's representative."""
        if len(self.full) > 1:
            self._collapse(list(range(len(self.full))), max(x.level for x in self.full) + 1)
        part = np.concatenate(self.filling) if self.filled else None
        return Sealed(
            self.k, self.n, self.full[0].items if self.full else None, self.full[0].weight if self.full else 0, part, self.block if part is not None else 0,
            [self.open_item] if self.open_seen else [], [self.open_seen] if self.open_seen else [], self.weight_sum, self.collapses, self.height, self.sample_total, self.sample_squares, 0, self.comparisons,
        )


@dataclass
class Sealed:
    k: int
    n: int
    full: np.ndarray | None
    full_weight: int
    part: np.ndarray | None
    part_weight: int
    rest: list
    rest_weights: list[int]
    weight_sum: int = 0
    collapses: int = 0
    height: int = 0
    sample_total: int = 0
    sample_squares: int = 0
    merged: int = 0  # levels of merging so far
    comparisons: float = 0.0


class Merger:
    """The collecting node: arrivals enter at level 0 with their weights."""

    def __init__(self, k: int, buffers: int = 64, seed: int = 0):
        if buffers < 2:
            raise ValueError("a merger needs two buffers")
        self.k, self.b, self.rng = k, buffers, np.random.default_rng(seed)
        self.full: list[Buffer] = []
        self.items, self.weight = None, 0  # the partial buffer
        self.rest, self.rest_weights = [], []
        self.n = self.weight_sum = self.collapses = self.height = self.sample_total = self.sample_squares = self.levels = self.before = 0
        self.parity, self.comparisons = False, 0.0

    @property
    def merged(self) -> int:
        """Levels of merging above the nodes' trees, here and before."""
        return self.before + self.levels

    def absorb(self, s: Sealed) -> None:
        if s.k != self.k:
            raise ValueError("sketches of different layouts do not merge")
        self.n += s.n
        self.weight_sum += s.weight_sum
        self.collapses += s.collapses
        self.height = max(self.height, s.height)
        self.before = max(self.before, s.merged)
        self.comparisons += s.comparisons
        self.sample_total += s.sample_total
        self.sample_squares += s.sample_squares
        if s.full is not None:
            self._add(s.full, s.full_weight)
        if s.part is not None and len(s.part):
            self._absorb_partial(s.part, s.part_weight)
        self.rest += list(s.rest)
        self.rest_weights += list(s.rest_weights)
        if len(self.rest) > 4 * self.k:
            self._pool()

    def _add(self, items: np.ndarray, weight: int) -> None:
        if len(self.full) >= self.b:
            places, level = choose("lowest", [x.level for x in self.full], self.b)
            made, self.parity = collapse([self.full[i] for i in places], self.parity, level)
            self.full = [x for i, x in enumerate(self.full) if i not in set(places)] + [made]
            self.weight_sum, self.collapses, self.levels = self.weight_sum + made.weight, self.collapses + 1, max(self.levels, level)
            self.comparisons += len(places) * self.k * np.log2(max(len(places), 2))
        self.full.append(Buffer(ordered(items), weight, 0))

    def _thin(self, items: np.ndarray, light: int, heavy: int) -> np.ndarray:
        """One of each heavy/light elements; a short last block leaves its representative as a rest."""
        ratio = heavy // light
        if light * ratio != heavy:
            raise ValueError("weights of partial buffers must be multiples")
        whole = len(items) // ratio
        kept = items[np.arange(whole) * ratio + self.rng.integers(0, ratio, whole)] if whole else items[:0]
        left = items[whole * ratio :]
        if len(left):
            self.rest.append(left[self.rng.integers(len(left))])
            self.rest_weights.append(len(left) * light)
        return kept

    def _absorb_partial(self, items: np.ndarray, weight: int) -> None:
        if self.items is None:
            self.items, self.weight = items, weight
            return
        if weight < self.weight:
            items = self._thin(items, weight, self.weight)
        elif weight > self.weight:
            self.items = self._thin(self.items, self.weight, weight)
            self.weight = weight
        both = np.concatenate([self.items, items])
        while len(both) >= self.k:
            self._add(both[: self.k], self.weight)
            both = both[self.k :]
        self.items = both if len(both) else None

    def _pool(self) -> None:
        """Replace many rests by k, at equal steps of their weighted sequence, with the same total weight."""
        values = np.array(self.rest, dtype=self.full[0].items.dtype if self.full else None)
        ordered_values, running = weighted_merge([(values, np.array(self.rest_weights))])
        total, m = int(running[-1]), self.k
        edges = np.arange(m + 1, dtype=object) * total // m
        weights = np.diff(edges).astype(np.int64)
        spots = np.searchsorted(running, [int(a) + (int(w) + 1) // 2 for a, w in zip(edges[:-1], weights, strict=True)], "left")
        keep = weights > 0
        self.rest, self.rest_weights = list(ordered_values[spots[keep]]), weights[keep].tolist()

    def parts(self) -> list[tuple[np.ndarray, np.ndarray | int]]:
        out = [(x.items, x.weight) for x in self.full]
        if self.items is not None:
            out.append((self.items, self.weight))
        if self.rest:
            like = self.full[0].items if self.full else self.items
            out.append((np.array(self.rest, None if like is None else like.dtype), np.array(self.rest_weights, np.int64)))
        return out

    def seal(self) -> Sealed:
        """For a next tier of collectors."""
        if len(self.full) > 1:
            made, self.parity = collapse(self.full, self.parity, 0)
            self.full, self.weight_sum, self.collapses, self.levels = [made], self.weight_sum + made.weight, self.collapses + 1, self.levels + 1
        return Sealed(
            self.k, self.n, self.full[0].items if self.full else None, self.full[0].weight if self.full else 0, self.items, self.weight if self.items is not None else 0,
            self.rest, self.rest_weights, self.weight_sum, self.collapses, self.height + self.levels, self.sample_total, self.sample_squares, self.merged, self.comparisons,
        )

    def certificate(self) -> float:
        if not self.collapses:
            return 0.0
        return max((self.weight_sum - self.collapses - 1) / 2, 0) + max((x.weight for x in self.full), default=0)
