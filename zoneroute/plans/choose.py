"""Choice of the physical strategy for a batch of queries, with the reason."""

from __future__ import annotations

from dataclasses import dataclass

#: A network goes to every task only below this many arcs (about 120 bytes an arc in a task's memory).
KERNEL_ARCS = 5_000_000
ANY_DETOUR_PM = 1_000_000


@dataclass(frozen=True)
class Choice:
    method: str
    reason: str


def choose(arcs: int, queries: int, eps_pm: int | None, repeated: bool = False) -> Choice:
    """``eps_pm``: None for least-outside queries. ``repeated``: the same network and zones serve many batches."""
    if eps_pm is None or eps_pm >= ANY_DETOUR_PM:
        if repeated:
            return Choice("contracted hub labels", "least-outside on a fixed network: hub labels of the contracted network make a batch one join")
        return Choice("contracted", "least-outside: one search on the contracted network")
    if eps_pm == 0:
        return Choice("time-first", "no detour: the time-first completion of the source is the answer")
    if arcs <= KERNEL_ARCS:
        return Choice("query parallel", f"{arcs} arcs fit every task: {queries} label-setting searches without a shuffle")
    return Choice("bulk", f"{arcs} arcs exceed the bound of {KERNEL_ARCS}: rounds over partitioned labels")
