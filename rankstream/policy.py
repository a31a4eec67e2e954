"""Collapse policies and the sampling schedule, shared by kernel and simulator."""

from __future__ import annotations

POLICIES = ("lowest", "pairwise", "pairwise_eager", "onelevel")


def choose(policy: str, levels: list[int], b: int) -> tuple[list[int], int]:
    """(places of the full buffers to collapse, level of the result); no places if the policy has no move left.

    ``lowest``: all buffers of the lowest level; a lone one is first raised
    until it has company. ``pairwise``: two buffers of the lowest level that has
    two, else the two lowest. ``onelevel``: all fresh buffers once; results are
    never collapsed again.
    """
    order = sorted(range(len(levels)), key=lambda i: levels[i])
    if policy == "onelevel":
        fresh = [i for i in order if levels[i] == 0]
        return (fresh, 1) if len(fresh) >= max(2, b // 2) else ([], 0)
    if policy.startswith("pairwise"):
        for a, c in zip(order, order[1:], strict=False):
            if levels[a] == levels[c]:
                return [a, c], levels[a] + 1
        return order[:2], levels[order[1]] + 1
    if policy != "lowest":
        raise ValueError(f"policy must be one of {POLICIES}")
    level = levels[order[1]]  # the lowest, or the next one to which a lone lowest is raised
    return [i for i in order if levels[i] <= level], level + 1


def ready(policy: str, levels: list[int], b: int) -> bool:
    """Whether a policy collapses before room is short."""
    if policy == "pairwise_eager":
        return len(set(levels)) < len(levels)
    return policy == "onelevel" and sum(x == 0 for x in levels) >= max(2, b // 2)
