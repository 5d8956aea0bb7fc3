"""Run generators over arrays of numeric keys: up to `release_batch` records leave and enter at a time.

A generator is fed pieces of its stream and yields (run, segment rank, first position, keys, serials). It holds the
configured number of records and the piece that it was fed last; `live` tells which serials it still holds, so the
caller can forget the rows of the others. With a batch of one it releases what the heaps release.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np

from ..config import RunConfig
from .heaps import IN_LOW, IN_UP, LOW, UP
from .rules import RELEASE, State

Piece = tuple[np.ndarray, np.ndarray]  # keys and serials
Out = tuple[int, int, int, np.ndarray, np.ndarray]
NONE: Piece = (np.empty(0), np.empty(0, np.int64))


def joined(*pieces: Piece) -> Piece:
    pieces = [p for p in pieces if len(p[0])]
    return (np.concatenate([p[0] for p in pieces]), np.concatenate([p[1] for p in pieces])) if pieces else NONE


def cut(p: Piece, which) -> Piece:
    return p[0][which], p[1][which]


def rising(p: Piece) -> Piece:
    """In order of keys, then serials; a stable sort of sorted pieces merges them."""
    order = np.argsort(p[0], kind="stable")
    return cut(p, order)


class Generator:
    """What both methods share: pending records, those that wait for the next run, and positions."""

    def __init__(self, cfg: RunConfig, room: int):
        self.cfg, self.room, self.batch = cfg, room, cfg.release_batch
        self.pending, self.waiting = NONE, []
        self.run, self.counts = 0, [0, 0, 0, 0]

    def emit(self, segment: int, p: Piece) -> Iterator[Out]:
        if len(p[0]):
            yield self.run, segment, self.counts[segment], *p
            self.counts[segment] += len(p[0])

    def next_run(self) -> Piece:
        """The records of the next run, sorted."""
        p, self.waiting = rising(joined(*self.waiting)), []
        self.run, self.counts = self.run + 1, [0, 0, 0, 0]
        return p

    def feed(self, keys: np.ndarray, serials: np.ndarray) -> Iterator[Out]:
        self.pending = joined(self.pending, (keys, serials))
        while len(self.pending[0]):
            space = self.room - self.size()
            if space > 0:
                n = min(space, len(self.pending[0]), max(self.batch, space if not self.begun() else self.batch))
                taken, self.pending = cut(self.pending, slice(0, n)), cut(self.pending, slice(n, None))
                yield from self.admit(taken)
            else:
                yield from self.release()

    def finish(self) -> Iterator[Out]:
        while self.size():
            yield from self.release()


class SingleHeap(Generator):
    """Replacement by one heap: records under the last released one wait for the next run."""

    def __init__(self, cfg: RunConfig):
        super().__init__(cfg, cfg.memory)
        self.held, self.last = NONE, None

    def size(self) -> int:
        return len(self.held[0]) + sum(len(w[0]) for w in self.waiting)

    def begun(self) -> bool:
        return self.last is not None

    def live(self) -> np.ndarray:
        return joined(self.held, *self.waiting, self.pending)[1]

    def admit(self, p: Piece) -> Iterator[Out]:
        late = p[0] < self.last if self.last is not None else np.zeros(len(p[0]), bool)
        if late.any():
            self.waiting.append(cut(p, late))
        self.held = rising(joined(self.held, cut(p, ~late)))
        return iter(())

    def release(self) -> Iterator[Out]:
        if not len(self.held[0]):
            self.held = self.next_run()
        out, self.held = cut(self.held, slice(0, self.batch)), cut(self.held, slice(self.batch, None))
        self.last = out[0][-1]
        yield from self.emit(UP, out)


class Gap:
    """The gap buffer over arrays: parks the first released records, then keeps what lies in the valid range."""

    def __init__(self, size: int, streams: int):
        self.capacity, self.streams = size, streams
        self.reset()

    def reset(self) -> None:
        self.held: list[Piece] = []
        self.range: tuple | None = None
        self.closed = self.capacity < 2

    def size(self) -> int:
        return sum(len(p[0]) for p in self.held)

    def parking(self) -> bool:
        return not self.closed and self.range is None

    def inside(self, keys: np.ndarray) -> np.ndarray:
        if self.range is None or self.closed:
            return np.zeros(len(keys), bool)
        return (keys >= self.range[0]) & (keys <= self.range[1])

    def store(self, p: Piece) -> tuple[Piece, Piece]:
        """Keep a piece that fits; what is to be flushed below and above."""
        self.held.append(p)
        if self.size() < self.capacity:
            return NONE, NONE
        if self.streams == 1 and self.range is not None:
            self.closed = True
            return NONE, NONE
        return self.flush()

    def flush(self) -> tuple[Piece, Piece]:
        keys, serials = rising(joined(*self.held))
        at = int(np.argmax(np.diff(keys))) if len(keys) > 1 else 0
        low, up = (keys[: at + 1], serials[: at + 1]), (keys[at + 1 :], serials[at + 1 :])
        self.range = (low[0][-1], up[0][0] if len(up[0]) else low[0][-1])
        if self.streams == 1:
            self.held = [up]
            return low, NONE
        self.held = []
        return low, cut(up, slice(None, None, -1))

    def end(self) -> tuple[Piece, Piece]:
        if self.range is None and self.held and self.streams == 2:
            return self.flush()
        return rising(joined(*self.held)), NONE


class DualHeap(Generator):
    """Two heaps as two sorted arrays that stay apart in value.

    A step releases a batch from the heap that the release rule names. Records that either heap may hold are
    split by value, the least of them to the lower heap, as many as the placement rule sends there.
    """

    def __init__(self, cfg: RunConfig, seed: int):
        if not cfg.separation:
            raise ValueError("over arrays the heaps always stay apart in value")
        super().__init__(cfg, cfg.heap_size())
        self.ahead, gap = cfg.buffers()
        self.gap = Gap(gap, cfg.gap_streams)
        self.state = State(seed)
        self.low, self.up = NONE, NONE
        self.bounds: list | None = None
        self.early = cfg.gap_init == "early" and gap >= 2

    def size(self) -> int:
        return len(self.low[0]) + len(self.up[0]) + sum(len(w[0]) for w in self.waiting)

    def finish(self) -> Iterator[Out]:
        yield from super().finish()
        yield from self.flushed(self.gap.end())
        self.gap.reset()

    def begun(self) -> bool:
        return self.bounds is not None

    def live(self) -> np.ndarray:
        return joined(self.low, self.up, *self.waiting, *self.gap.held, self.pending)[1]

    def flushed(self, parts: tuple[Piece, Piece]) -> Iterator[Out]:
        yield from self.emit(IN_LOW, parts[0])
        yield from self.emit(IN_UP, parts[1])

    def lower_count(self, keys: np.ndarray, sample: np.ndarray) -> int:
        """How many of the sorted keys the placement rule sends to the lower heap."""
        n, rule, s = len(keys), self.cfg.placement, self.state
        if rule in ("mean", "median"):
            return int(np.searchsorted(keys, np.mean(sample) if rule == "mean" else np.median(sample), "right"))
        if rule == "random":
            return sum(s.random.random() >= 0.5 for _ in range(n))
        if rule == "alternate":
            lower = (n + s.placed_upper) // 2
            s.placed_upper = s.placed_upper ^ (n % 2 == 1)
            return lower
        if rule == "balancing":
            low, up = len(self.low[0]), len(self.up[0])
            return int(np.clip((low + up + n) // 2 - low, 0, n))
        return 0 if s.more_useful() else n

    def admit(self, p: Piece) -> Iterator[Out]:
        if self.early and self.gap.parking():
            space = self.gap.capacity - self.gap.size()
            part, p = cut(p, slice(0, space)), cut(p, slice(space, None))
            self.bounds = [part[0].min(), part[0].max()] if self.bounds is None else [min(self.bounds[0], part[0].min()), max(self.bounds[1], part[0].max())]
            yield from self.flushed(self.gap.store(part))
            self.early = self.gap.parking()
        while self.bounds and (inside := self.gap.inside(p[0])).any():
            which = np.flatnonzero(inside)[: self.gap.capacity - self.gap.size()]
            yield from self.flushed(self.gap.store(cut(p, which)))
            p = cut(p, np.setdiff1d(np.arange(len(p[0])), which))
        if not len(p[0]):
            return
        if self.bounds:
            above = p[0] >= self.bounds[1]
            below = ~above & (p[0] <= self.bounds[0])
            between = ~above & ~below
            if between.any():
                self.waiting.append(cut(p, between))
        else:
            above = p[0] >= self.up[0][0] if len(self.up[0]) else np.zeros(len(p[0]), bool)
            below = ~above & (p[0] <= self.low[0][-1]) if len(self.low[0]) else np.zeros(len(p[0]), bool)
            between = ~above & ~below
            if between.any():
                free = rising(cut(p, between))
                sample = np.concatenate([p[0], self.pending[0][: max(self.ahead - len(p[0]), 0)]])
                k = self.lower_count(free[0], sample)
                self.low, self.up = rising(joined(self.low, cut(free, slice(0, k)))), rising(joined(cut(free, slice(k, None)), self.up))
        self.low = rising(joined(self.low, cut(p, below))) if below.any() else self.low
        self.up = rising(joined(self.up, cut(p, above))) if above.any() else self.up
        self.state.size = [len(self.low[0]), len(self.up[0])]

    def release(self) -> Iterator[Out]:
        s = self.state
        if not len(self.low[0]) and not len(self.up[0]):
            yield from self.flushed(self.gap.end())
            self.gap.reset()
            self.bounds, s.first, s.released = None, None, [0, 0]
            p = self.next_run()
            k = self.lower_count(p[0], p[0])
            self.low, self.up = cut(p, slice(0, k)), cut(p, slice(k, None))
        s.size = [len(self.low[0]), len(self.up[0])]
        side = bool(RELEASE[self.cfg.release](s, self.low[0][-1], self.up[0][0]) if all(s.size) else s.size[1])
        s.gave_upper = side
        if side:
            out, self.up = cut(self.up, slice(0, self.batch)), cut(self.up, slice(self.batch, None))
        else:
            at = max(0, len(self.low[0]) - self.batch)
            out, self.low = cut(cut(self.low, slice(at, None)), slice(None, None, -1)), cut(self.low, slice(0, at))
        s.released[side] += len(out[0])
        s.first = out[0][0] if s.first is None else s.first
        if self.bounds is None:
            self.bounds = [min(out[0][0], out[0][-1]), max(out[0][0], out[0][-1])]
        else:
            self.bounds[side] = out[0][-1]
        if self.gap.parking():
            space = self.gap.capacity - self.gap.size()
            yield from self.flushed(self.gap.store(cut(out, slice(0, space))))
            out = cut(out, slice(space, None))
            # the buffer's flush split what was parked; records released with it lie outside its range
        yield from self.emit(UP if side else LOW, out)


def generator(method: str, cfg: RunConfig, seed: int) -> Generator:
    return SingleHeap(cfg) if method == "single_heap" else DualHeap(cfg, seed)
