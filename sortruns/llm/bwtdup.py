"""Exact substring dedup by merging shard Burrows-Wheeler transforms.

Every byte covered by a 400-byte string that also starts anywhere else goes. Besides, passages of 50 words that
another document holds too are counted, which may have fewer bytes. Both run over windows of symbols (bytes,
or words) in three steps:

1. Winnowing. Each window picks its least-hashed gram, its anchor; equal windows pick equal grams at equal
   places. Windows in a row with one anchor form a run, whose context is all their symbols. A run whose anchor
   occurs once has no repeated window and goes.
2. Runs that share their whole context are repeated throughout. Contexts are told apart by 128 bits, a hash of
   the anchor and one of another kind of the whole; carrying the bytes of every such run would move the input
   six times over.
3. One representative of each distinct context of an anchor is compared by its transform. Cut into 8-byte
   symbols from the anchor on, the contexts of a bucket are split into shards; each shard is suffix-sorted alone,
   and the shards' transforms are merged by refining their interleave symbol by symbol, which also yields the
   common prefixes. Intervals with a common prefix of a window's symbols, with the bytes around them, are the
   repeated windows. No suffix of another shard is ever sorted again.

Anchors with over CONTEXTS distinct contexts are halved by where their windows begin: the windows of a half
share more symbols around the anchor, and the contexts are dealt anew by those. Halving ends with windows that
are wholly alike. So no group grows with the input, and no window is left out. Strings never cross documents.

Defined results: null text is as empty text; texts under 400 bytes lose nothing; rows that repeat a doc_id
repeat each other's strings, but are one document to passages; strings are judged on the input, not on what is
left.
"""

from __future__ import annotations

import hashlib
import itertools
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
import xxhash
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import BLANK, by_ids, materialize, mix64, prefix_hash, sliding_hash, slices, utf8, words


@dataclass(frozen=True)
class Unit:
    """Windows of `length` symbols of `width` bytes, with anchors of `gram` symbols; `across` leaves out
    windows that only one document holds."""

    length: int
    gram: int
    width: int
    across: bool

    def symbols(self, text: pa.Array) -> tuple[np.ndarray, np.ndarray]:
        data, off = utf8(text)
        return (data, off) if self.width == 1 else words(data, off, BLANK, _SAME)


_SAME = np.arange(256, dtype=np.uint8)
BYTES = Unit(400, 192, 1, False)
WORDS = Unit(50, 16, 8, True)
#: By their number in the column `unit`.
UNITS = (BYTES, WORDS)
#: Distinct contexts that are compared in one group; larger groups are halved.
CONTEXTS = 1024
#: Contexts in a shard, and bytes of contexts that a bucket gathers before it merges.
SHARD, BUCKET_BYTES = 256, 1 << 18
#: Windows of texts that are winnowed at a time.
STRETCH = 1 << 17
SYMBOL = 8
_PLACE = np.uint64((1 << 20) - 1)


def least_of(x: np.ndarray, width: int) -> np.ndarray:
    """Minimum of each `width` neighbours, by doubling."""
    if len(x) < width:
        return x[:0]
    m, s = x, 1
    while 2 * s <= width:
        m = np.minimum(m[:-s], m[s:])
        s *= 2
    return np.minimum(m[: len(m) - (width - s)], m[width - s :]) if s < width else m


def winnow(data: np.ndarray, off: np.ndarray, unit: Unit = BYTES) -> list[np.ndarray]:
    """Runs of all rows: row, first and last window, anchor place (in the row), anchor and context hash."""
    n = len(data) - unit.gram + 1
    if n <= unit.length - unit.gram:
        return [np.empty(0, np.int64)] * 4 + [np.empty(0, np.uint64)] * 2
    h = sliding_hash(prefix_hash(data), unit.gram)
    anchor = least_of((h & ~_PLACE) | np.arange(n, dtype=np.uint64), unit.length - unit.gram + 1) & _PLACE
    at = np.arange(len(anchor))
    inside = at + unit.length <= np.repeat(off[1:], np.diff(off))[: len(anchor)]
    same = inside[1:] & inside[:-1] & (anchor[1:] == anchor[:-1])  # rows are length - 1 windows apart
    s0, s1 = np.flatnonzero(inside & ~np.r_[False, same]), np.flatnonzero(inside & ~np.r_[same, False])
    p, r = anchor[s0].astype(np.int64), np.searchsorted(off, s0, "right") - 1
    raw, digest = memoryview(np.ascontiguousarray(data)).cast("B"), xxhash.xxh3_64_intdigest
    ends = zip((s0 * unit.width).tolist(), ((s1 + unit.length) * unit.width).tolist(), strict=True)
    context = np.fromiter((digest(raw[a:b]) for a, b in ends), np.uint64, len(s0)) ^ mix64(p - s0)
    return [r, s0 - off[r], s1 - off[r], p - off[r], h[p], context]


def _runs(batches: Iterator[pa.RecordBatch], carried: list[str]) -> Iterator[pa.RecordBatch]:
    """Runs in every unit, with the carried columns of their row; without, only what the anchors are counted by."""
    for batch in batches:
        for (a, b), (u, unit) in itertools.product(slices(batch["text"], STRETCH), enumerate(UNITS)):
            data, off = unit.symbols(batch["text"][a:b])
            for x in range(0, max(len(data) - unit.length + 1, 1), STRETCH):  # a longer text is one row; stretches share all but one symbol of a window
                short = len(data) < STRETCH + unit.length
                part = data if short else data[x : x + STRETCH + unit.length - 1]
                row, *places, anchor, context = winnow(part, off if short else np.array([0, len(part)]), unit)
                pick = pa.array(row + a)
                owner = batch["owner"].take(pick) if unit.across else pa.array(np.zeros(len(row), np.int64))
                own = [batch[k].take(pick) for k in carried]
                at = [pa.array((v + x).astype(np.int32)) for v in places] if carried else []
                yield pa.RecordBatch.from_arrays([*own, *at, pa.array(np.full(len(row), u, np.int32)), owner, *(pa.array(v.view(np.int64)) for v in (anchor, context))], [*carried, *(["s0", "s1", "p"] if carried else []), "unit", "owner", "anchor", "context"])
                if short:
                    break


class Transform:
    """Burrows-Wheeler transform of a set of strings; symbol 0 ends each string and differs from every other end."""

    __slots__ = ("symbols", "places", "strings")

    def __init__(self, symbols: np.ndarray, places: np.ndarray, strings: int):
        self.symbols, self.places, self.strings = symbols, places, strings


def transform(text: np.ndarray, base: int, depth: int) -> Transform:
    """Of the concatenated strings, by prefix doubling up to `depth` symbols. Places count from base."""
    ends = text == 0
    n, m = len(text), int(ends.sum())
    rank = np.where(ends, np.cumsum(ends) - 1, text + (m - 1))
    k = 1
    while True:
        far = np.full(n, 0, np.int64)
        far[: n - k] = rank[k:] + 1
        key = rank * (max(int(rank.max()), int(far.max())) + 2) + far
        order = np.argsort(key, kind="stable")
        new = np.r_[True, key[order[1:]] != key[order[:-1]]]
        rank = np.empty(n, np.int64)
        rank[order] = np.cumsum(new) - 1
        k *= 2
        if k >= depth or new.all():
            break
    return Transform(np.where(order > 0, text[order - 1], 0), order + base, m)


def interleave(a: Transform, b: Transform, depth: int) -> tuple[Transform, np.ndarray]:
    """The transform of both sets, and the common prefix of each suffix with the one before, up to depth.

    The h-th round moves every symbol of the interleave that is right for h - 1 symbols to its own
    bucket, in order. Places where symbol or former block change begin a block: the common prefix there is h - 1.
    """
    n, ends = len(a.symbols) + len(b.symbols), a.strings + b.strings
    # rows of each side in the order of their symbols, without the ends: two rising sequences of (symbol, place)
    own = [np.argsort(t.symbols, kind="stable")[t.strings :] for t in (a, b)]
    symbol = np.concatenate([a.symbols[own[0]], b.symbols[own[1]]])
    major = symbol * n
    from_b = np.repeat([False, True], [len(a.symbols), len(b.symbols)])
    head = np.repeat([False, True], [a.strings, b.strings])
    block = np.zeros(n, np.int32)
    prefix = np.full(n, depth, np.int32)
    blocks = 0
    for h in range(1, depth + 1):
        at = np.concatenate([np.flatnonzero(~from_b)[own[0]], np.flatnonzero(from_b)[own[1]]])
        order = np.argsort(major + at, kind="stable")  # merges the two sequences
        begins = np.ones(n, bool)
        s, k = symbol[order], block[at[order]]
        begins[ends + 1 :] = (s[1:] != s[:-1]) | (k[1:] != k[:-1])
        from_b = np.concatenate([head, order >= len(own[0])])
        prefix[begins & (prefix == depth)] = h - 1
        block = np.cumsum(begins, dtype=np.int32)
        if block[-1] == blocks:
            break
        blocks = block[-1]
    symbols = np.empty(n, np.int64)
    places = np.empty(n, np.int64)
    places[~from_b], places[from_b] = a.places, b.places
    symbols[~from_b], symbols[from_b] = a.symbols, b.symbols
    return Transform(symbols, places, ends), prefix


def merged(shards: list[Transform], depth: int) -> tuple[Transform, np.ndarray]:
    """All shards by rounds of pairs; a lone shard is merged with nothing, for its prefixes."""
    nothing = Transform(np.empty(0, np.int64), np.empty(0, np.int64), 0)
    if len(shards) == 1:
        return interleave(shards[0], nothing, depth)
    while len(shards) > 2:
        shards = [interleave(x, y, depth)[0] if y else x for x, y in zip(shards[::2], [*shards[1::2], None], strict=False)]
    return interleave(*shards, depth)


def repeated_windows(contexts: list[bytes], group: np.ndarray, lead: np.ndarray, windows: np.ndarray, shard: int = SHARD, unit: Unit = BYTES, owner: np.ndarray | None = None) -> list[np.ndarray]:
    """For each context the windows (from 0) that another context of its group has at the same place.

    lead: symbols before the anchor; windows: how many start in the context. With owners, the other context
    has to have another owner.
    """
    n = len(contexts)
    heads = SYMBOL // unit.width  # places of a window's begin inside a whole symbol
    depth = (unit.length - heads + 1) * unit.width // SYMBOL
    size = np.array([len(c) for c in contexts])
    first = lead * unit.width % SYMBOL  # byte of the first whole symbol
    count = (size - first) // SYMBOL
    parts = [np.frombuffer(c, "<u8", int(k), int(f)) for c, k, f in zip(contexts, count, first, strict=True)]
    known, code = np.unique(np.concatenate(parts), return_inverse=True)
    at = np.concatenate([[0], np.cumsum(count)])
    text = np.zeros(at[-1] + n, np.int64)
    begin = at[:-1] + np.arange(n)
    text[np.arange(at[-1]) + np.repeat(np.arange(n), count)] = code + 1
    begin = np.append(begin, len(text))
    shards = [transform(text[begin[i] : begin[min(i + shard, n)]], begin[i], depth) for i in range(0, n, shard)]
    whole, prefix = merged(shards, depth)
    block = np.cumsum(prefix < depth)
    alike = np.bincount(block)[block] > 1
    place, block = whole.places[alike], block[alike]
    string = np.searchsorted(begin, place, "right") - 1
    nth = place - begin[string]
    parts = []
    rest = unit.length * unit.width - depth * SYMBOL  # bytes of a window around its whole symbols
    flat, base = np.frombuffer(b"".join(contexts), np.uint8), np.cumsum(size) - size
    for head in range(heads):  # the window starts `head` bytes before a whole symbol
        start = (first[string] + nth * SYMBOL) // unit.width - head
        ok = (start >= 0) & (start < windows[string])
        x, b, s = string[ok], block[ok], start[ok]
        around = np.zeros(len(x), np.uint64)
        if rest:
            byte = np.r_[0:head, unit.length - rest + head : unit.length]
            around = flat[(base[x] + s)[:, None] + byte].view("<u8").ravel()
        parts.append((x, s, b, around))
    x, s, b, around = (np.concatenate(p) for p in zip(*parts, strict=True))
    keys = (around, s - lead[x], b, group[x])
    order = np.lexsort(keys)
    fresh = np.ones(len(order), bool)
    if len(order):
        fresh[1:] = np.any([k[order[1:]] != k[order[:-1]] for k in keys], axis=0)
    own = (np.arange(n) if owner is None else owner)[x[order]]
    begins = np.flatnonzero(fresh)
    shared = np.minimum.reduceat(own, begins) != np.maximum.reduceat(own, begins) if len(order) else np.empty(0, bool)
    hit = order[shared[np.cumsum(fresh) - 1]]
    x, s = x[hit], s[hit]
    by = np.lexsort((s, x))
    x, s = x[by], s[by]
    cut = np.searchsorted(x, np.arange(n + 1))
    return [s[a:b] for a, b in zip(cut, cut[1:], strict=False)]


#: What tells a context, and what a piece of one is in comparison: the windows from `first` on whose places by the
#: anchor are in lo .. hi - 1. Pieces of equal part and twin are compared.
_CONTEXT = ["anchor", "context"]
_GROUP = ["unit", "part", "twin"]
_PIECE = {"unit": pa.int32(), "part": pa.int64(), "twin": pa.int64(), "lo": pa.int32(), "hi": pa.int32(), "anchor": pa.int64(), "context": pa.int64(), "owner": pa.int64(), "first": pa.int32(), "lead": pa.int32(), "windows": pa.int32(), "raw": pa.binary()}
_PIECES = "unit int, part long, twin long, lo int, hi int, anchor long, context long, owner long, first int, lead int, windows int, raw binary"
_FOUND = "anchor long, context long, first int, last int"


def _batch(rows: list[tuple]) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array([r[k] for r in rows], t) for k, t in enumerate(_PIECE.values())], list(_PIECE))


def _merge(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Rows come group by group; whole groups are gathered to buckets of about BUCKET_BYTES."""
    held: list[tuple] = []
    total, last = 0, None

    def finish() -> pa.RecordBatch:
        unit, part, twin, _, _, anchor, context, owner, begin, lead, windows, raw = (list(v) for v in zip(*held, strict=True))
        _, group = np.unique(np.array([part, twin]), axis=1, return_inverse=True)
        u = UNITS[unit[0]]
        starts = repeated_windows(raw, group.ravel(), np.array(lead), np.array(windows), unit=u, owner=np.array(owner) if u.across else None)
        out: list[list] = [[], [], [], []]
        for a, c, f, s in zip(anchor, context, begin, starts, strict=True):
            if len(s):
                new = np.flatnonzero(np.r_[True, s[1:] != s[:-1] + 1])
                for k, v in enumerate(([a] * len(new), [c] * len(new), (f + s[new]).tolist(), (f + s[np.r_[new[1:] - 1, len(s) - 1]]).tolist())):
                    out[k] += v
        return pa.RecordBatch.from_arrays([pa.array(v, t) for v, t in zip(out, (pa.int64(),) * 2 + (pa.int32(),) * 2, strict=True)], [*_CONTEXT, "first", "last"])

    for batch in batches:
        for r in zip(*(batch[c].to_pylist() for c in _PIECE), strict=True):
            if held and r[:3] != last and (total >= BUCKET_BYTES or r[0] != last[0]):
                yield finish()
                held, total = [], 0
            held.append(r)
            total, last = total + len(r[-1]), r[:3]
    if held:
        yield finish()


def _contexts(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """The symbols of the representatives' contexts, each as one piece."""
    for batch in batches:
        out, total = [], 0
        for i, runs in enumerate(batch["runs"].to_pylist()):
            symbols = [u.symbols(batch["text"][i : i + 1])[0] if any(r["unit"] == k for r in runs) else None for k, u in enumerate(UNITS)]
            for r in runs:
                unit = UNITS[r["unit"]]
                piece = symbols[r["unit"]][r["s0"] : r["s1"] + unit.length].tobytes()
                out.append((r["unit"], r["anchor"], 0, 0, unit.length - unit.gram + 1, r["anchor"], r["context"], r["owner"], 0, r["p"] - r["s0"], r["s1"] - r["s0"] + 1, piece))
                total += len(piece)
                if total > 1 << 23:
                    yield _batch(out)
                    out, total = [], 0
        yield _batch(out)


def halves(piece: tuple) -> list[tuple]:
    """A piece's windows in the lower and the upper half of lo .. hi - 1, dealt by the symbols that all windows of
    such a half share."""
    u, part, twin, lo, hi, *known, first, lead, windows, raw = piece
    out, unit = [], UNITS[u]
    w = unit.width
    for a, b in ((lo, (lo + hi) // 2), ((lo + hi) // 2, hi)):
        x, y = max(0, lead - b + 1), min(windows - 1, lead - a)
        if x <= y:
            shared = raw[(lead - a) * w : (lead + unit.length - b + 1) * w]
            keys = (xxhash.xxh3_64_intdigest(shared, seed) - (1 << 63) for seed in (a + 1, (1 << 32) + a))
            out.append((u, *keys, a, b, *known, first + x, lead - x, y - x + 1, raw[x * w : (y + unit.length) * w]))
    return out


def _halve(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        rows = [h for r in zip(*(batch[c].to_pylist() for c in _PIECE), strict=True) for h in halves(r)]
        yield from (_batch(rows[k : k + 4096]) for k in range(0, len(rows), 4096))


def _by_unit(value) -> F.Column:
    """An expression by the column `unit`."""
    out = F.when(F.col("unit") == 0, F.lit(value(UNITS[0])))
    for k, u in enumerate(UNITS[1:], 1):
        out = out.when(F.col("unit") == k, F.lit(value(u)))
    return out


def compared(pieces: DataFrame, contexts: int) -> DataFrame:
    """Ranges of windows (first, last) of each context that another piece of its group has too."""
    found = None
    n = int(pieces.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    while True:
        pieces = materialize(pieces)
        sizes = pieces.groupBy(*_GROUP).agg(F.count(F.lit(1)).alias("n"), F.min("owner").alias("x"), F.max("owner").alias("y"), F.max("hi").alias("hi"), F.min("lo").alias("lo"))
        large = sizes.where(F.col("n") > contexts)
        large = materialize(large.select(*_GROUP, (F.col("hi") - F.col("lo") == 1).alias("leaf"), ((F.col("x") != F.col("y")) | ~_by_unit(lambda u: u.across)).alias("shared")))
        none = large.isEmpty()
        few = pieces if none else by_ids(pieces, large.select(*_GROUP), _GROUP, keep=False)
        more = few.repartition(n, *_GROUP).sortWithinPartitions(*_GROUP).mapInArrow(_merge, _FOUND)
        found = more if found is None else found.unionByName(more)
        if none:
            return materialize(found)
        # one place by the anchor and all symbols shared: these windows are alike
        leaf = by_ids(pieces, materialize(large.where("leaf AND shared").select(*_GROUP)), _GROUP)
        found = materialize(found.unionByName(leaf.select(*_CONTEXT, "first", F.col("first").alias("last"))))
        pieces = by_ids(pieces, materialize(large.where("NOT leaf").select(*_GROUP)), _GROUP).mapInArrow(_halve, _PIECES)


def repeats(docs: DataFrame, contexts: int = CONTEXTS) -> DataFrame:
    """doc_id, h, unit, start, stop: ranges of symbols that are repeated, overlapping ones included. docs has doc_id, text, h."""
    kind = docs.schema["doc_id"].dataType.simpleString()
    docs = docs.select("doc_id", "h", F.xxhash64("doc_id").alias("owner"), "text")
    spots = docs.select("owner", "text").mapInArrow(lambda it: _runs(it, []), "unit int, owner long, anchor long, context long")
    anchors = spots.groupBy("unit", "anchor").agg(F.count(F.lit(1)).alias("n"), *(f(c).alias(f"{n}_{c}") for c in ("owner", "context") for n, f in (("least", F.min), ("most", F.max))))
    anchors = anchors.where(F.when(_by_unit(lambda u: u.across), F.col("least_owner") != F.col("most_owner")).otherwise(F.col("n") > 1))
    anchors = materialize(anchors.select("unit", "anchor", (F.col("least_context") != F.col("most_context")).alias("mixed")))
    runs = docs.mapInArrow(lambda it: _runs(it, ["doc_id", "h"]), f"doc_id {kind}, h long, s0 int, s1 int, p int, unit int, owner long, anchor long, context long")
    hits = materialize(runs.join(anchors.hint("shuffle_hash"), ["unit", "anchor"]))
    mixed = hits.where("mixed")
    rep = F.min(F.struct("doc_id", "h", "s0", "s1", "p")).alias("rep")
    kinds = mixed.groupBy("unit", *_CONTEXT).agg(F.count(F.lit(1)).alias("copies"), F.min("owner").alias("owner"), F.max("owner").alias("other"), rep)
    copied = F.when(_by_unit(lambda u: u.across), F.col("owner") != F.col("other")).otherwise(F.col("copies") > 1)
    kinds = materialize(kinds.select("rep.*", "unit", *_CONTEXT, copied.alias("copied"), F.when(copied, F.col("context")).otherwise(F.col("owner")).alias("owner")))

    owned = materialize(kinds.groupBy("doc_id", "h").agg(F.collect_list(F.struct("s0", "s1", "p", "unit", *_CONTEXT, "owner")).alias("runs")))
    ids = materialize(owned.select("h").distinct())
    texts = by_ids(docs, ids, "h").dropDuplicates(["doc_id", "h"])
    texts = texts.join(owned, texts["doc_id"].eqNullSafe(owned["doc_id"]) & (texts["h"] == owned["h"])).select("text", "runs")
    found = compared(texts.mapInArrow(_contexts, _PIECES), contexts)

    length = _by_unit(lambda u: u.length)
    whole = hits.where("NOT mixed").select("doc_id", "h", "unit", F.col("s0").alias("start"), (F.col("s1") + length).alias("stop"))
    copied = kinds.where("copied").select(*_CONTEXT, F.lit(None).cast("int").alias("first"), F.lit(None).cast("int").alias("last"))
    judged = materialize(copied.unionByName(found.join(copied, _CONTEXT, "left_anti")))
    some = mixed.join(judged, _CONTEXT)
    some = some.select("doc_id", "h", "unit", (F.col("s0") + F.coalesce("first", F.lit(0))).alias("start"), (F.coalesce(F.col("s0") + F.col("last"), F.col("s1")) + length).alias("stop"))
    return whole.unionByName(some)


def _joined(ranges: list[tuple[int, int]]) -> list[list[int]]:
    """Maximal ranges of overlapping or touching ones, in order."""
    out: list[list[int]] = []
    for a, b in sorted(ranges):
        if out and a <= out[-1][1]:
            out[-1][1] = max(out[-1][1], b)
        else:
            out.append([a, b])
    return out


def _ranges(lists: pa.Array) -> Iterator[list[tuple[int, int]]]:
    """(start, stop) pairs by row; a null has none."""
    flat = lists.flatten()
    start, stop = (flat.field(k).to_pylist() for k in ("start", "stop"))
    at = np.cumsum([0, *(n or 0 for n in pc.list_value_length(lists).to_pylist())]).tolist()
    for a, b in zip(at, at[1:], strict=False):
        yield list(zip(start[a:b], stop[a:b], strict=True))


def _remove(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        for a, b in slices(batch["text"]):
            part = batch.slice(a, b - a)
            kept, spans, passages = [], [], []
            for text, gone, found in zip(part["text"].to_pylist(), _ranges(part["spans"]), _ranges(part["passages"]), strict=True):
                raw, gone = (text or "").encode(), _joined(gone)
                ends = [0, *itertools.chain(*gone), len(raw)]
                kept.append(b"".join(raw[x:y] for x, y in zip(ends[::2], ends[1::2], strict=True)))
                spans.append(len(gone))
                passages.append(len(_joined(found)))
            yield pa.RecordBatch.from_arrays([part["doc_id"], part["n_bytes"], pa.array(kept, pa.binary()), pa.array(spans, pa.int64()), pa.array(passages, pa.int64())], ["doc_id", "n_bytes", "kept", "n_spans", "n_passages"])


def substring_dedup(docs: DataFrame, contexts: int = CONTEXTS, with_text: bool = False) -> DataFrame:
    """doc_id, n_bytes, n_removed, n_spans, kept_sha256, n_passages (and the kept bytes) for each row of docs.

    n_passages: maximal passages of 50 words and more that lie in strings of 50 words which another
    document holds too, blanks aside. They are counted, not removed.
    """
    kind = docs.schema["doc_id"].dataType.simpleString()
    docs = docs.select("doc_id", "text", F.xxhash64(F.coalesce("text", F.lit(""))).alias("h"))
    of = lambda unit, name: F.collect_set(F.when(F.col("unit") == UNITS.index(unit), F.struct("start", "stop"))).alias(name)
    spans = materialize(repeats(docs, contexts).groupBy("doc_id", "h").agg(of(BYTES, "spans"), of(WORDS, "passages")))
    ids = materialize(spans.select("h").distinct())
    raw = F.coalesce("text", F.lit("")).cast("binary")
    size = F.octet_length(raw).cast("long").alias("n_bytes")
    none = by_ids(docs, ids, "h", keep=False).select("doc_id", size, raw.alias("kept"), *(F.lit(0).cast("long").alias(c) for c in ("n_spans", "n_passages")))
    some = by_ids(docs, ids, "h")
    some = some.join(spans, some["doc_id"].eqNullSafe(spans["doc_id"]) & (some["h"] == spans["h"]), "left").select(some["doc_id"], "text", size, "spans", "passages")
    some = some.mapInArrow(_remove, f"doc_id {kind}, n_bytes long, kept binary, n_spans long, n_passages long")
    removed = (F.col("n_bytes") - F.octet_length("kept")).alias("n_removed")
    return none.unionByName(some).select("doc_id", "n_bytes", removed, "n_spans", F.sha2("kept", 256).alias("kept_sha256"), "n_passages", *["kept"] * with_text)


def op3_substring_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return substring_dedup(spark.read.parquet(f"{sf_dir}/documents.parquet"))


OP3_SQL = r"""
WITH b AS (SELECT doc_id, hex(encode(coalesce(text, ''))) AS t, octet_length(encode(coalesce(text, ''))) AS n FROM documents),
w AS (SELECT doc_id, s, hash(substr(t, 2 * s + 1, 800)) AS x FROM b, range(n - 399) r(s) WHERE n >= 400),
d AS (SELECT x FROM w GROUP BY x HAVING count(*) > 1),
m AS (SELECT doc_id, s FROM w SEMI JOIN d USING (x)),
i AS (SELECT doc_id, s, CASE WHEN lag(s) OVER o >= s - 400 THEN 0 ELSE 1 END AS new FROM m WINDOW o AS (PARTITION BY doc_id ORDER BY s)),
g AS (SELECT *, sum(new) OVER (PARTITION BY doc_id ORDER BY s) AS k FROM i),
p AS (SELECT doc_id, min(s) AS a, max(s) + 400 AS z FROM g GROUP BY doc_id, k),
q AS (SELECT *, coalesce(lag(z) OVER (PARTITION BY doc_id ORDER BY a), 0) AS before FROM p),
wd AS (SELECT doc_id, list_filter(regexp_split_to_array(coalesce(text, ''), '[\x20\x09-\x0D]+'), lambda x: x <> '') AS ws FROM documents),
pw AS (SELECT doc_id, s, hash(array_to_string(ws[s + 1 : s + 50], ' ')) AS x FROM wd, range(len(ws) - 49) r(s) WHERE len(ws) >= 50),
pd AS (SELECT x FROM pw GROUP BY x HAVING min(doc_id) < max(doc_id)),
pm AS (SELECT doc_id, CASE WHEN lag(s) OVER (PARTITION BY doc_id ORDER BY s) >= s - 50 THEN 0 ELSE 1 END AS new FROM pw SEMI JOIN pd USING (x)),
pn AS (SELECT doc_id, CAST(sum(new) AS BIGINT) AS passages FROM pm GROUP BY doc_id),
e AS (SELECT doc_id, CAST(sum(z - a) AS BIGINT) AS removed, count(*) AS spans, max(z) AS last, list([before, a] ORDER BY a) AS kept FROM q GROUP BY doc_id)
SELECT doc_id, CAST(n AS BIGINT) AS n_bytes, coalesce(removed, 0) AS n_removed, coalesce(spans, 0) AS n_spans,
  sha256(unhex(CASE WHEN kept IS NULL THEN t ELSE array_to_string(list_transform(kept, lambda c: substr(t, 2 * c[1] + 1, 2 * (c[2] - c[1]))), '') || substr(t, 2 * last + 1) END)) AS kept_sha256, coalesce(passages, 0) AS n_passages
FROM b LEFT JOIN e USING (doc_id) LEFT JOIN pn USING (doc_id)
"""
