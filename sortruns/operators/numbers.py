"""The sequential generators over whole numbers: what `heaps` releases, in the same order, for less per record.

A record is one integer, its key above its serial, so heaps compare integers and no tuple is made. Serials and
codes (4 * run + segment rank) leave in lists or arrays, about a piece of input at a time; the caller holds the rows.
Beside the memory one piece of input is held. One heap, and two heaps that stay apart in value under the
mean as placement and the random release; the other rules and texts are left to `heaps`. Where only lengths of runs
are asked for, two heaps go by every rule, over keys alone: which of equal keys leaves first changes no length.
"""

from __future__ import annotations

from collections.abc import Iterable, Iterator, Sequence
from heapq import heapify, heappop, heappush, heapreplace
from itertools import accumulate
from operator import sub
from random import Random

import numpy as np

from ..config import RunConfig
from .heaps import IN_LOW, IN_UP, LOW, UP

#: Bits of a serial under its key.
BITS = 36
ONE, MASK = 1 << BITS, (1 << BITS) - 1
#: Memories from which one heap goes by blocks; records of a block at most, rounds to decide one, and records under which
#: a block counts as hardly decided.
LARGE, BLOCK, ROUNDS, FEW = 500, 8192, 16, 64
Out = tuple[Sequence[int], Sequence[int]]


def suits(cfg: RunConfig, method: str) -> bool:
    if cfg.memory_unit != "records" or cfg.release_batch != 1 or not cfg.ascending:
        return False
    return method == "single_heap" or method == "dual_heap" and cfg.placement == "mean" and cfg.release == "random" and cfg.separation and cfg.gap_init == "late" and cfg.gap_streams == 2


def suits_lengths(cfg: RunConfig, method: str) -> bool:
    return method == "dual_heap" and cfg.memory_unit == "records" and cfg.release_batch == 1 and cfg.ascending and cfg.separation and cfg.gap_init == "late" and cfg.gap_streams == 2


def _records(keys: np.ndarray, first: int) -> list[int]:
    if first + len(keys) > ONE:
        raise OverflowError(f"a stream of more than {ONE} records")
    if not len(keys) or -(1 << 62 - BITS) < keys.min() and keys.max() < 1 << 62 - BITS:
        return ((keys.astype(np.int64) << BITS) + np.arange(first, first + len(keys))).tolist()
    return [(k << BITS) + i for i, k in enumerate(keys.tolist(), first)]


def single(pieces: Iterable[np.ndarray], memory: int) -> Iterator[Out]:
    """single_heap over pieces of keys, by blocks where the memory makes them worth it."""
    return _single_by_block(pieces, memory) if memory >= LARGE else _single_by_record(pieces, memory)


def _single_by_record(pieces: Iterable[np.ndarray], memory: int) -> Iterator[Out]:
    """A record at a time."""
    heap: list[int] = []
    waiting: list[int] = []
    count, code, begun = 0, UP, False
    for keys in pieces:
        ids: list[int] = []
        codes: list[int] = []
        new = _records(keys, count)
        count += len(new)
        if not begun:
            free = memory - len(heap)
            heap += new[:free]
            new = new[free:]
            if not new:
                continue
            begun = True
            heapify(heap)
        for e in new:
            if not heap:
                heap, waiting = waiting, []
                heapify(heap)
                code += 4
            least = heap[0]
            i = least & MASK
            ids.append(i)
            codes.append(code)
            if e < least - i:  # a key under the last one released
                heappop(heap)
                waiting.append(e)
            else:
                heapreplace(heap, e)
        yield ids, codes
    for rest in (heap, waiting):
        if rest:
            yield [e & MASK for e in sorted(rest)], [code] * len(rest)
        code += 4


def _single_by_block(pieces: Iterable[np.ndarray], memory: int) -> Iterator[Out]:
    """Blocks are decided in a few rounds, and record by record where that gets nowhere."""
    heap, waiting = (np.empty(0, np.int64), np.empty(0, np.int64)), []  # keys and serials of the run in order; parts of the next
    count, code, begun, held = 0, UP, False, 0
    block = min(memory, BLOCK)
    for keys in pieces:
        ids: list[np.ndarray] = []
        codes: list[np.ndarray] = []
        new, serials = np.asarray(keys), np.arange(count, count + len(keys))
        count += len(new)
        if not begun:
            free = memory - held
            waiting.append((new[:free], serials[:free]))
            held += min(free, len(new))
            new, serials = new[free:], serials[free:]
            if not len(new):
                continue
            begun, heap, waiting = True, _in_order(waiting), []
        while len(new):
            if not len(heap[0]):
                heap, waiting = _in_order(waiting), []
                code += 4
            out, done, stays, heap = _block(*heap, new[:block], serials[:block])
            ids.append(out)
            waiting.append(stays)
            if done < min(block, len(new), FEW) and len(heap[0]):  # few could be decided
                new, serials = new[done:], serials[done:]
                out, late, heap = _by_record(*heap, new[:block], serials[:block])
                ids.append(out)
                done = len(late)
                waiting.append((new[:done][late], serials[:done][late]))
            codes += [np.full(len(x), code) for x in ids[len(codes) :]]
            new, serials = new[done:], serials[done:]
        if ids:
            yield np.concatenate(ids), np.concatenate(codes)
    for _, rest in (heap if begun else _in_order(waiting), _in_order(waiting if begun else [])):
        if len(rest):
            yield rest, np.full(len(rest), code)
        code += 4


def _in_order(parts: list[tuple[np.ndarray, np.ndarray]]) -> tuple[np.ndarray, np.ndarray]:
    """Keys and serials by key, ties by serial."""
    if not parts:
        return np.empty(0, np.int64), np.empty(0, np.int64)
    keys, serials = (np.concatenate(x) for x in zip(*parts, strict=True))
    by = np.lexsort((serials, keys))
    return keys[by], serials[by]


def _block(keys: np.ndarray, serials: np.ndarray, new: np.ndarray, named: np.ndarray) -> tuple[np.ndarray, int, tuple[np.ndarray, np.ndarray], tuple[np.ndarray, np.ndarray]]:
    """Released serials, how many new records were taken, those for the next run, and the heap that is left.

    Record i is taken as the i-th least of the heap and of all records taken for this run leaves: those taken later
    are no less than what left before them. So whom a guess of the least set lets in is let in, more follow from
    what leaves then, and the guess is right up to where a round changes nothing.
    """
    both, names = np.concatenate([keys, new]), np.concatenate([serials, named])
    by = np.argsort(both, kind="stable")  # the heap is older than what comes
    place = np.empty(len(by), np.int64)
    place[by] = np.arange(len(by))
    own = place[len(keys) :]
    inside = np.zeros(len(by), bool)
    inside[place[: len(keys)]] = True
    taken = np.zeros(len(new), bool)
    leaves = np.full(len(new), len(by))
    done = 0
    for _ in range(ROUNDS):
        found = np.flatnonzero(inside)[: len(new)]
        leaves[: len(found)] = found
        now = own >= leaves
        differs = now != taken
        done = int(differs.argmax()) if differs.any() else len(new)
        if done == len(new):
            break
        taken = now
        inside[own[taken]] = True
    inside[own[done:]] = False  # what was not decided comes again
    there = np.flatnonzero(inside)
    done = min(done, len(there))  # a run ends where nothing is left of it
    gone, stay = by[there[:done]], by[there[done:]]
    late = ~taken[:done]
    return names[gone], done, (new[:done][late], named[:done][late]), (both[stay], names[stay])


def _by_record(keys: np.ndarray, serials: np.ndarray, new: np.ndarray, named: np.ndarray) -> tuple[np.ndarray, np.ndarray, tuple[np.ndarray, np.ndarray]]:
    """The same by a heap: released serials, which of the records taken wait, and the heap that is left."""
    heap, out, late = list(zip(keys.tolist(), serials.tolist(), strict=True)), [], []
    for e in zip(new.tolist(), named.tolist(), strict=True):
        if not heap:
            break
        least = heap[0]
        out.append(least[1])
        late.append(e[0] < least[0])
        if late[-1]:  # a key under the last one released
            heappop(heap)
        else:
            heapreplace(heap, e)
    heap.sort()
    rest = np.array([k for k, _ in heap], keys.dtype), np.array([i for _, i in heap], np.int64)
    return np.array(out, np.int64), np.array(late, bool), rest


def dual(pieces: Iterable[np.ndarray], cfg: RunConfig, seed: int) -> Iterator[Out]:
    """dual_heap over pieces of keys. The lower heap holds reversed keys: 2 * serial - record."""
    ahead, gap_size = cfg.buffers()
    ahead, room, toss = max(ahead, 1), cfg.heap_size(), Random(seed).random
    source = iter(pieces)
    new: list[int] = []  # read and not yet taken, from `at` on; those before `end` have their look-ahead
    sums: list[int] = [0]
    at = end = count = size = 0
    more = True
    low: list[int] = []
    up: list[int] = []
    next_low: list[int] = []
    next_up: list[int] = []
    ids: list[int] = []
    codes: list[int] = []
    # records of keys from `high` on rise, those under `under` fall; the same of the run and the next
    high = under = next_high = next_under = None
    held: list[int] = []  # the gap buffer, and its valid range
    inside, outside = 1, 0
    code, parking, filling = 0, gap_size > 0, True

    def read() -> None:
        nonlocal new, sums, at, end, count, more
        del new[:at]
        at = 0
        while more and len(new) < ahead:
            keys = next(source, None)
            if keys is None:
                more = False
            else:
                new += _records(keys, count)
                count += len(keys)
        sums = list(accumulate((e >> BITS for e in new), initial=0))
        end = len(new) - ahead + 1 if more else len(new)

    def rises(e: int) -> bool:
        n = min(ahead, len(new) - at)
        return e >> BITS > (sums[at + n] - sums[at]) / n

    def flush() -> None:
        """Empty the gap buffer around its widest gap, which becomes its range."""
        nonlocal inside, outside, parking, held
        if len(held) == 2:
            a, b = held
            i, j = a & MASK, b & MASK
            a, b = a - i, b - j
            if b < a:
                a, b, i, j = b, a, j, i
            inside, outside, parking, held = a, b + ONE, False, []
            ids.append(i)
            ids.append(j)
            codes.append(code + IN_LOW)
            codes.append(code + IN_UP)
            return
        held.sort(key=lambda e: e >> BITS)
        keys = [e >> BITS for e in held]
        gaps = list(map(sub, keys[1:], keys))
        cut = gaps.index(max(gaps)) + 1 if gaps else 1
        inside, outside, parking = keys[cut - 1] << BITS, keys[min(cut, len(keys) - 1)] + 1 << BITS, False
        ids.extend([e & MASK for e in held[:cut]])
        codes.extend([code + IN_LOW] * cut)
        if cut < len(held):
            ids.extend([e & MASK for e in held[: cut - 1 : -1]])
            codes.extend([code + IN_UP] * (len(held) - cut))
        held = []

    def end_run() -> None:
        if parking and held:
            flush()
        held.sort(key=lambda e: e >> BITS)
        ids.extend([e & MASK for e in held])
        codes.extend([code + IN_LOW] * len(held))

    while True:
        # take records while the heaps have room
        while size < room:
            if at == end:
                if not more:
                    break
                if ids:
                    yield ids, codes
                    ids, codes = [], []
                read()
                continue
            e = new[at]
            if filling:
                if high is not None and e >= high:
                    heappush(up, e)
                elif under is not None and e < under:
                    heappush(low, 2 * (e & MASK) - e)
                elif rises(e):
                    heappush(up, e)
                    high = e - (e & MASK)
                else:
                    i = e & MASK
                    heappush(low, 2 * i - e)
                    under = e - i + ONE
                size += 1
            elif inside <= e < outside:
                held.append(e)
                if len(held) >= gap_size:
                    flush()
            else:
                if e >= high:
                    heappush(up, e)
                elif e < under:
                    heappush(low, 2 * (e & MASK) - e)
                elif next_high is not None and e >= next_high:
                    next_up.append(e)
                elif next_under is not None and e < next_under:
                    next_low.append(2 * (e & MASK) - e)
                elif rises(e):
                    next_up.append(e)
                    next_high = e - (e & MASK)
                else:
                    i = e & MASK
                    next_low.append(2 * i - e)
                    next_under = e - i + ONE
                size += 1
            at += 1
        if filling:
            filling, high, under = False, None, None
        if not low and not up:
            if not next_low and not next_up:
                break
            end_run()
            held = []
            code += 4
            low, up, next_low, next_up = next_low, next_up, [], []
            heapify(low)
            heapify(up)
            high = under = next_high = next_under = None
            inside, outside, parking = 1, 0, gap_size > 0
        if low and up:
            side = toss() < 0.5
        else:
            side = not low
        if side:
            e = heappop(up)
            i = e & MASK
            high = e - i
            if under is None:
                under = high + ONE
            segment = UP
        else:
            e = heappop(low)
            i = e & MASK
            under = i - e + ONE
            if high is None:
                high = under - ONE
            segment = LOW
        size -= 1
        if parking:
            held.append(e if side else 2 * i - e)
            if len(held) >= gap_size:
                flush()
        else:
            ids.append(i)
            codes.append(code + segment)
    end_run()
    if ids:
        yield ids, codes


def lengths(pieces: Iterable[np.ndarray], cfg: RunConfig, seed: int) -> Iterator[int]:
    """Numbers of records of the runs that dual_heap makes of pieces of keys. The lower heap holds negated keys.

    A run has all records taken so far but those that wait for the next one and those of runs before it, so no
    released record is looked at again. Coins are tossed in the order of dual_heap.
    """
    ahead, gap_size = cfg.buffers()
    ahead, room, toss = max(ahead, 1), cfg.heap_size(), Random(seed).random
    placement, release = cfg.placement, cfg.release
    by_coin, in_turn, by_distance, by_size = release == "random", release == "alternate", release == "min_distance", release == "balancing"
    source = iter(pieces)
    new: list[int] = []  # read and not yet taken, from `at` on; those before `end` have their look-ahead
    sums: list[int] = [0]
    at = end = gone = done = 0  # gone: taken and no longer in `new`; done: in runs that have ended
    more = True
    low: list[int] = []
    up: list[int] = []
    next_low: list[int] = []
    next_up: list[int] = []
    far = 1 << 70
    high = under = 0  # from the first release of a run on: keys from `high` on rise, those up to `under` fall; the same of the next run
    next_high, next_under = far, -far
    gave_up, gave_low = 0, 0  # released by each heap in this run
    placed_upper = gave_upper = True
    first: int | None = None
    held: list[int] = []  # the gap buffer, and its valid range
    inside, outside = 1, 0
    parking, filling = gap_size > 0, True

    def read() -> None:
        nonlocal new, sums, at, end, gone, more
        del new[:at]
        gone += at
        at = 0
        while more and len(new) < ahead:
            keys = next(source, None)
            if keys is None:
                more = False
            else:
                new += keys.tolist()
        sums = list(accumulate(new, initial=0)) if placement == "mean" else []
        end = len(new) - ahead + 1 if more else len(new)

    def more_useful() -> bool:
        n, m = len(up) + len(next_up), len(low) + len(next_low)
        return (gave_up / n if n else 0.0) >= (gave_low / m if m else 0.0)

    def rises(key: int) -> bool:
        """What the placement rule says of the record at `at`."""
        if placement == "mean":
            n = min(ahead, len(new) - at)
            return key > (sums[at + n] - sums[at]) / n
        if placement == "random":
            return toss() < 0.5
        if placement == "alternate":
            return not placed_upper
        if placement == "balancing":
            return len(up) + len(next_up) <= len(low) + len(next_low)
        if placement == "useful":
            return more_useful()
        sample = sorted(new[at : at + ahead])
        n = len(sample)
        return key > (sample[(n - 1) // 2] + sample[n // 2]) / 2

    def flush() -> None:
        """Empty the gap buffer around its widest gap, which becomes its range."""
        nonlocal inside, outside, parking, held
        held.sort()
        gaps = list(map(sub, held[1:], held))
        cut = gaps.index(max(gaps))
        inside, outside, parking, held = held[cut], held[cut + 1], False, []

    while True:
        # take records while the heaps have room
        while len(low) + len(up) + len(next_low) + len(next_up) < room:
            if at == end:
                if not more:
                    break
                read()
                continue
            e = new[at]
            if inside <= e <= outside:
                held.append(e)
                if len(held) >= gap_size:
                    flush()
            elif filling:  # the bounds of the next run serve the first one
                if e >= next_high:
                    placed_upper = True
                elif e <= next_under:
                    placed_upper = False
                else:
                    placed_upper = rises(e)
                    if placed_upper:
                        next_high = e
                    else:
                        next_under = e
                if placed_upper:
                    up.append(e)
                else:
                    low.append(-e)
            elif e >= high:
                heappush(up, e)
            elif e <= under:
                heappush(low, -e)
            elif e >= next_high:
                next_up.append(e)
                placed_upper = True
            elif e <= next_under:
                next_low.append(-e)
                placed_upper = False
            else:
                placed_upper = rises(e)
                if placed_upper:
                    next_up.append(e)
                    next_high = e
                else:
                    next_low.append(-e)
                    next_under = e
            at += 1
        if filling:
            filling, next_high, next_under = False, far, -far
            heapify(low)
            heapify(up)
        # release records one by one, each replaced by the next that was read, up to where less simple things happen
        while True:
            if not up:
                if not low:
                    break
                side = False
            elif not low:
                side = True
            elif by_coin:
                side = toss() < 0.5
            elif in_turn:
                side = not gave_upper
            elif by_distance:
                side = toss() < 0.5 if first is None else abs(up[0] - first) <= abs(first + low[0])
            elif by_size:
                side = len(up) + len(next_up) >= len(low) + len(next_low)
            else:
                side = more_useful()
            gave_upper = side
            if side:
                key = high = up[0]
                gave_up += 1
            else:
                key = under = -low[0]
                gave_low += 1
            if first is None:
                first = high = under = key
            if parking:
                held.append(key)
                if len(held) >= gap_size:
                    flush()
            if at == end:
                heappop(up if side else low)
                if more:
                    break
                continue
            e = new[at]
            if inside <= e <= outside:
                heappop(up if side else low)
                break
            at += 1
            if e >= high:
                if side:
                    heapreplace(up, e)
                else:
                    heappop(low)
                    heappush(up, e)
            elif e <= under:
                if side:
                    heappop(up)
                    heappush(low, -e)
                else:
                    heapreplace(low, -e)
            else:
                heappop(up if side else low)
                if e >= next_high:
                    next_up.append(e)
                    placed_upper = True
                elif e <= next_under:
                    next_low.append(-e)
                    placed_upper = False
                else:
                    at -= 1  # the rule looks at what is ahead of this record, itself included
                    placed_upper = rises(e)
                    at += 1
                    if placed_upper:
                        next_up.append(e)
                        next_high = e
                    else:
                        next_low.append(-e)
                        next_under = e
        if not low and not up and (at == len(new) and not more or len(next_low) + len(next_up) == room):
            n = gone + at - len(next_low) - len(next_up) - done
            if n:
                yield n
            done += n
            if not next_low and not next_up:
                return
            low, up, next_low, next_up = next_low, next_up, [], []
            heapify(low)
            heapify(up)
            if placement == "balancing":
                while abs(len(up) - len(low)) > 1:
                    big, small = (up, low) if len(up) > len(low) else (low, up)
                    heappush(small, -heappop(big))
            next_high, next_under = far, -far
            gave_up = gave_low = 0
            first, held = None, []
            inside, outside, parking = 1, 0, gap_size > 0
