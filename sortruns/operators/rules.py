"""Placement rules (which heap takes a record) and release rules (which heap gives one).

A rule answers True for the upper heap. State is what the generator shows: sizes of the heaps, records
each has released in this run, and the numeric value of the record and of the look-ahead sample.
"""

from __future__ import annotations

from bisect import bisect_left, insort
from collections import deque
from collections.abc import Callable, Iterator
from random import Random
from typing import Any


class LookAhead:
    """FIFO of the next records. `take` gives the oldest with the sample that the placement rules judge
    it by: all records held at that moment, itself included. Keys without a mean, such as texts, are judged by
    the sample's lower median, in their own order. With a weigher of rows, size is a weight."""

    def __init__(self, stream: Iterator[tuple[Any, Any]], size: int, median: bool, is_number: Callable[[Any], bool], weigh: Callable[[Any], int] | None = None):
        self.stream = stream
        self.held: deque = deque()
        self.sum, self.ordered = 0, [] if median else None
        self.numbers: bool | None = None
        self.is_number = is_number
        self.size = max(size, 1)
        self.weigh, self.weight = weigh, 0
        self._fill()

    def _fill(self) -> None:
        while (self.weight if self.weigh else len(self.held)) < self.size and self._read():
            pass

    def _read(self) -> bool:
        record = next(self.stream, None)
        if record is not None:
            if self.weigh:
                self.weight += self.weigh(record[1])
            v = record[0]
            if self.numbers is None:
                self.numbers = self.is_number(v)
                if not self.numbers:
                    self.ordered = []
            self.held.append(record)
            if self.ordered is None:
                self.sum += v
            else:
                insort(self.ordered, v)
        return record is not None

    def take(self) -> tuple[Any, Any, Any] | None:
        """Record, its key, and the sample's mean (or median); None at the end of the input."""
        if not self.held:
            return None
        n = len(self.held)
        if self.ordered is None:
            centre = self.sum / n
        elif self.numbers:
            centre = (self.ordered[(n - 1) // 2] + self.ordered[n // 2]) / 2
        else:
            centre = self.ordered[(n - 1) // 2]
        record = self.held.popleft()
        v = record[0]
        if self.weigh:
            self.weight -= self.weigh(record[1])
        if self.ordered is None:
            self.sum -= v
        else:
            self.ordered.pop(bisect_left(self.ordered, v))
        self._fill()
        return record, v, centre


class State:
    """What rules may look at. Index 0 is the lower heap, 1 the upper one."""

    def __init__(self, seed: int):
        self.random = Random(seed)
        self.size, self.released = [0, 0], [0, 0]
        self.placed_upper = self.gave_upper = True
        self.first: float | None = None

    def ratio(self, side: int) -> float:
        return self.released[side] / self.size[side] if self.size[side] else 0.0

    def more_useful(self) -> bool:
        return self.ratio(1) >= self.ratio(0)


PLACE: dict[str, Callable[[State, float, float], bool]] = {
    "random": lambda s, v, centre: s.random.random() < 0.5,
    "mean": lambda s, v, centre: v > centre,
    "median": lambda s, v, centre: v > centre,
    "alternate": lambda s, v, centre: not s.placed_upper,
    "useful": lambda s, v, centre: s.more_useful(),
    "balancing": lambda s, v, centre: s.size[1] <= s.size[0],
}

RELEASE: dict[str, Callable[[State, float, float], bool]] = {
    "random": lambda s, low, up: s.random.random() < 0.5,
    "alternate": lambda s, low, up: not s.gave_upper,
    "useful": lambda s, low, up: s.more_useful(),
    "balancing": lambda s, low, up: s.size[1] >= s.size[0],
    "min_distance": lambda s, low, up: s.random.random() < 0.5 if s.first is None else abs(up - s.first) <= abs(s.first - low),
}
