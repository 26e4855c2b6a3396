"""Shares of the memory budget by level."""

from __future__ import annotations


def split(total: int, k: int, threads: int = 1, mode: str = "front_heavy") -> list[int]:
    """Blocks for the levels 1..k.

    ``front_heavy``: two frames a thread for the last level; of the rest two thirds for the first level and one third evenly for
    those between, or all for the first where there are two levels. ``equal``: the same for all but the last, as the cost model assumes.
    """
    if k < 1 or total < 1:
        raise ValueError("at least one level and one block")
    if k == 1:
        return [total]
    last = min(2 * threads, max(1, total - (k - 1)))
    rest = max(k - 1, total - last)
    if mode == "equal":
        base, more = divmod(rest, k - 1)
        return [base + (i < more) for i in range(k - 1)] + [last]
    if mode != "front_heavy":
        raise ValueError(f"unknown split {mode!r}")
    if k == 2:
        return [rest, last]
    middle = max(1, rest // 3 // (k - 2))
    return [max(1, rest - middle * (k - 2)), *[middle] * (k - 2), last]
