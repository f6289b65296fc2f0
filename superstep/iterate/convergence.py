"""When a loop stops.  A condition looks at the closed round's measures."""

from __future__ import annotations

import time
from collections.abc import Callable
from dataclasses import dataclass, field

from .driver import RoundLog


class Condition:
    def met(self, log: RoundLog) -> bool:
        raise NotImplementedError

    def __str__(self) -> str:
        return type(self).__name__


@dataclass
class Empty(Condition):
    """The last round left no working set."""

    def met(self, log):
        last = log.last()
        return last is not None and last.metrics.get("frontier") == 0

    __str__ = Condition.__str__


@dataclass
class Unchanged(Condition):
    """The last round changed no entry."""

    def met(self, log):
        last = log.last()
        return last is not None and last.metrics.get("changes") == 0

    __str__ = Condition.__str__


@dataclass
class Threshold(Condition):
    """A measure fell below ``eps``; with ``difference`` it moved by less than that between two rounds."""

    metric: str
    eps: float
    difference: bool = False

    def met(self, log):
        seen = log.series(self.metric)
        if self.difference:
            return len(seen) > 1 and abs(seen[-1] - seen[-2]) < self.eps
        return bool(seen) and seen[-1] < self.eps

    def __str__(self):
        return f"Threshold({self.metric} < {self.eps:g})"


@dataclass
class Rounds(Condition):
    """So many rounds were closed; without a number never."""

    n: int | None

    def met(self, log):
        return self.n is not None and len(log.rounds) >= self.n

    def __str__(self):
        return f"Rounds({self.n})"


@dataclass
class Deadline(Condition):
    seconds: float
    clock: Callable[[], float] = field(default=time.time, repr=False)

    def met(self, log):
        return self.clock() - log.started >= self.seconds

    def __str__(self):
        return f"Deadline({self.seconds:g} s)"


@dataclass
class _Several(Condition):
    parts: tuple[Condition, ...]
    rule: Callable

    def met(self, log):
        return self.rule(p.met(log) for p in self.parts)

    def __str__(self):
        return f"{self.rule.__name__}({', '.join(map(str, self.parts))})"


def any_of(*parts: Condition) -> Condition:
    return _Several(parts, any)


def all_of(*parts: Condition) -> Condition:
    return _Several(parts, all)
