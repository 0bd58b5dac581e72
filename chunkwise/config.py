"""Parameters of a run."""

from __future__ import annotations

from dataclasses import dataclass


@dataclass(frozen=True)
class RunParams:
    """n partitions (and workers), m chunks a partition, k further copies, l stressed workers at stress s.

    slots: subqueries a worker runs at once. max_copies: attempts at one chunk that may run at once.
    patience: failures of one chunk, and unanswered pings of all its holders, before a run gives up.
    """

    n: int = 4
    m: int = 10
    k: int = 1
    l: int = 0  # noqa: E741
    s: int = 0
    direction: int = 1
    scheduler: str = "lqf"
    reexecute: bool = True
    max_copies: int = 2
    slots: int = 1
    ping_seconds: float = 0.05
    patience: int = 20
    seed: int = 1

    def __post_init__(self):
        if not 0 <= self.k < self.n or self.m < 1 or self.slots < 1 or self.direction not in (1, -1):
            raise ValueError(f"bad parameters: {self}")

    def layout(self) -> tuple:
        """What decides where rows lie."""
        return self.n, self.m, self.k, self.direction
