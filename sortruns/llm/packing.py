"""Packing documents into sequences by shortest-pack-first over the length histogram.

A document is its token ids and an end id; it is cut into full sequences and a rest. Only the histogram of
the at most 1024 lengths goes to the driver. Lengths are placed longest first, each into the open pack with
most room, by counts of whole packing patterns. What would be padding is then filled: the least filled
packs are taken apart and their pieces, cut where needed, close the gaps of the fullest; a last open
sequence is split at powers of two. Pieces find their slot by their rank among those of their length.

Defined results: null text is as empty text, the end id alone; repeated rows are packed alike, each once.
"""

from __future__ import annotations

import base64
import json
import zlib
from collections.abc import Iterator

import numpy as np
from sortruns import _tokenizer_assets
import pyarrow as pa
import tiktoken
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .common import by_ids, held, materialize, slices, tidy

#: The same vocabulary, merges and pre-tokeniser as byte_bpe_50k.json, whose added tokens are matched as
#: well; tests compare the ids.
VOCABULARY = "byte_bpe_50k.tiktoken"
LENGTH, END = 1024, 0
#: Gaps of up to LENGTH // SLACK tokens stay, so that no document is cut for a sliver.
SLACK = 128
#: Pieces of one length that are ranked in one cell, about; ranks in a stretch that slots are looked up by.
CELL, STRETCH = 1 << 16, 1 << 16
#: Slots that are broadcast at most; beyond that both sides are shuffled.
BROADCAST_SLOTS = 200_000


def added_tokens(path: str) -> dict[str, int]:
    """The added tokens of a tokenizer file; a text is split at them before anything else."""
    with open(path, encoding="utf-8") as f:
        added = json.load(f)["added_tokens"]
    if any(t[k] for t in added for k in ("single_word", "lstrip", "rstrip", "normalized")):
        raise ValueError("added tokens are matched as they are written only")
    return {t["content"]: t["id"] for t in added}


def encoder(path: str) -> tiktoken.Encoding:
    """The encoding of a rank file and of the added tokens in the tokenizer file beside it."""

    def make() -> tiktoken.Encoding:
        with open(path, "rb") as f:
            ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, f)}
        added = added_tokens(path.removesuffix(".tiktoken") + ".json")
        return tiktoken.Encoding("packing", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=ranks, special_tokens=added)

    return held(("packing", path), make)


class Pack:
    """`count` sequences of one pattern. A part is (length of pieces, first rank, start, size); its
    ranks run on from the first, one for each sequence."""

    __slots__ = ("count", "parts", "total")

    def __init__(self, count: int, parts: list[tuple[int, int, int, int]]):
        self.count, self.parts, self.total = count, parts, sum(p[3] for p in parts)

    def split(self, n: int) -> tuple[Pack, Pack | None]:
        """The first n sequences and the others, if any."""
        if n == self.count:
            return self, None
        return Pack(n, self.parts), Pack(self.count - n, [(a, rank + n, s, k) for a, rank, s, k in self.parts])


def shortest_pack_first(histogram: dict[int, int], length: int = LENGTH) -> list[Pack]:
    """Patterns over whole pieces: longest lengths first, each to the open pack with most room."""
    rooms: list[list[Pack]] = [[] for _ in range(length + 1)]
    most = 0
    for size in sorted(histogram, reverse=True):
        rank, left = 0, histogram[size]
        while left:
            while most >= size and not rooms[most]:
                most -= 1
            if most >= size:
                taken, rest = (p := rooms[most].pop()).split(min(left, p.count))
                if rest:
                    rooms[most].append(rest)
                new = Pack(taken.count, [*taken.parts, (size, rank, 0, size)])
            else:
                new = Pack(left, [(size, rank, 0, size)])
            rooms[length - new.total].append(new)
            rank, left = rank + new.count, left - new.count
        most = length
    return [p for room in rooms for p in room]


def padded(p: Pack, length: int = LENGTH) -> bool:
    """Whether a pattern has more padding than is left as it is; a power of two has none."""
    return length - p.total > length // SLACK and p.total & (p.total - 1) != 0


def fill_gaps(packs: list[Pack], length: int = LENGTH) -> list[Pack]:
    """Close the gaps of padded packs with cut pieces of the least filled ones."""
    done = [p for p in packs if not padded(p, length)]
    open_ = sorted((p for p in packs if padded(p, length)), key=lambda p: -p.total)
    at = 0
    while at < len(open_):
        if at == len(open_) - 1:
            p = open_.pop()
            if p.count == 1:
                done += _by_powers(p)
                break
            fuller, giver = p.split(p.count - p.count // 2)
            open_ += [fuller, giver]
        fuller, giver = open_[at], open_.pop()
        n = min(fuller.count, giver.count)
        (fuller, more), (giver, others) = fuller.split(n), giver.split(n)
        if others:
            open_.append(others)
        *keep, (piece, rank, start, size) = giver.parts
        moved = min(size, length - fuller.total)
        new = Pack(n, [*fuller.parts, (piece, rank, start, moved)])
        if moved < size:
            keep.append((piece, rank, start + moved, size - moved))
        if keep:
            open_.append(Pack(n, keep))
        open_gap = padded(new, length)
        if not open_gap:
            done.append(new)
        open_[at : at + 1] = [x for x in (new if open_gap else None, more) if x]
    return done


def _by_powers(p: Pack) -> list[Pack]:
    """One open sequence as sequences whose totals are powers of two."""
    out, parts = [], list(p.parts)
    for k in range(p.total.bit_length() - 1, -1, -1):
        if p.total >> k & 1:
            room, own = 1 << k, []
            while room:
                piece, rank, start, size = parts.pop(0)
                n = min(size, room)
                own.append((piece, rank, start, n))
                if n < size:
                    parts.insert(0, (piece, rank, start + n, size - n))
                room -= n
            out.append(Pack(1, own))
    return out


def plan(histogram: dict[int, int], length: int = LENGTH) -> list[Pack]:
    return fill_gaps(shortest_pack_first(histogram, length), length)


def _pieces(batches: Iterator[pa.RecordBatch], path: str, with_ids: bool) -> Iterator[pa.RecordBatch]:
    enc = encoder(path)
    for batch in batches:
        for a, b in slices(batch["text"]):
            out: dict[str, list] = {k: [] for k in ("row", "start", "length", "crc", "tokens", "all", *["ids"] * with_ids)}
            for i, t in enumerate(batch["text"][a:b].to_pylist()):
                raw = np.array([*(enc.encode(t, allowed_special="all") if t else ()), END], "<u4").tobytes()
                n, whole = len(raw) // 4, zlib.crc32(raw)
                for s in range(0, n, LENGTH) if not with_ids else (0,):
                    piece = raw if with_ids else raw[4 * s : 4 * (s + LENGTH)]
                    for k, v in zip(out, (i, s, len(piece) // 4, zlib.crc32(piece), n, whole, *[piece] * with_ids), strict=True):
                        out[k].append(v)
            ids = batch["doc_id"][a:b].take(pa.array(out.pop("row"), pa.int64()))
            arrays = [ids, *(pa.array(v, pa.binary() if k == "ids" else pa.int64()) for k, v in out.items())]
            yield pa.RecordBatch.from_arrays(arrays, ["doc_id", *out])
        tidy()


def tokenised(docs: DataFrame, path: str, with_ids: bool = False) -> DataFrame:
    """Natural pieces of each document, or each document as one piece with its ids."""
    kind = docs.schema["doc_id"].dataType.simpleString()
    out = f"doc_id {kind}, start long, length long, crc long, tokens long, all long" + ", ids binary" * with_ids
    return docs.select("doc_id", "text").mapInArrow(lambda it: _pieces(it, path, with_ids), out)


def part_crc(ids: str, start: str, length: str) -> Column:
    """crc32 of ids[start : start + length]."""

    @F.arrow_udf("long")
    def crc(ids: pa.Array, start: pa.Array, length: pa.Array) -> pa.Array:
        parts = zip(ids.to_pylist(), start.to_pylist(), length.to_pylist(), strict=True)
        return pa.array([zlib.crc32(x[4 * s : 4 * (s + n)]) for x, s, n in parts], pa.int64())

    return crc(ids, start, length)


def pack(docs: DataFrame, path: str | None = None) -> DataFrame:
    """One row per piece: doc_id, start, length, ids_crc32, doc_tokens, sequence_id, offset."""
    spark, path = docs.sparkSession, path or _tokenizer_assets.path(VOCABULARY)
    pieces = materialize(tokenised(docs, path))
    histogram = {r["length"]: r["n"] for r in pieces.groupBy("length").agg(F.count(F.lit(1)).alias("n")).collect()}
    slots, sequence = [], 0
    for p in plan(histogram):
        offset = 0
        for size, rank, start, n in p.parts:
            slots.append((size, rank, rank + p.count, start, n, sequence - rank, offset))
            offset += n
        sequence += p.count
    slots = spark.createDataFrame(slots, "length long, first long, last long, part_start long, part long, base long, offset long")
    stretch = lambda c: F.floor(c / STRETCH).cast("long")
    slots = materialize(slots.withColumn("stretch", F.explode(F.sequence(stretch(F.col("first")), stretch(F.col("last") - 1)))))
    slots = F.broadcast(slots) if slots.count() <= BROADCAST_SLOTS else slots

    # ranks without a sort of all pieces of a length: by cell, after the cells before
    cells = spark.createDataFrame([(k, -(-n // CELL)) for k, n in histogram.items()], "length long, cells long")
    pieces = pieces.join(F.broadcast(cells), "length").withColumn("cell", F.pmod(F.xxhash64("doc_id", "start"), "cells")).drop("cells")
    counts = pieces.groupBy("length", "cell").agg(F.count(F.lit(1)).alias("n"))
    before = Window.partitionBy("length").orderBy("cell").rowsBetween(Window.unboundedPreceding, -1)
    counts = materialize(counts.select("length", "cell", F.coalesce(F.sum("n").over(before), F.lit(0)).alias("before")))
    nth = F.row_number().over(Window.partitionBy("length", "cell").orderBy("doc_id", "start", "all")) - 1
    ranked = pieces.withColumn("nth", nth).join(counts, ["length", "cell"]).withColumn("rank", F.col("before") + F.col("nth"))
    placed = ranked.withColumn("stretch", stretch(F.col("rank"))).join(slots, ["length", "stretch"]).where("rank >= first AND rank < last")
    placed = placed.select("doc_id", (F.col("start") + F.col("part_start")).alias("start"), F.col("part").alias("length"), (F.col("part") == F.col("length")).alias("whole"), "crc", "tokens", "all", (F.col("base") + F.col("rank")).alias("sequence_id"), "offset")
    placed = materialize(placed)
    cut = placed.where(~F.col("whole"))
    key = ["doc_id", "tokens", "all"]
    again = by_ids(docs.select("doc_id", "text"), materialize(cut.where("doc_id IS NOT NULL").select("doc_id").distinct()))
    if not cut.where("doc_id IS NULL").isEmpty():
        again = again.unionByName(docs.select("doc_id", "text").where("doc_id IS NULL"))
    again = tokenised(again, path, with_ids=True).select(*key, "ids").dropDuplicates(key)
    same = [cut[k].eqNullSafe(again[k]) for k in key]
    cut = cut.join(again, same[0] & same[1] & same[2]).select(*(cut[k] for k in cut.columns if k != "crc"), part_crc("ids", "start", "length").alias("crc"))
    out = placed.where("whole").unionByName(cut.select(*placed.columns))
    return out.select("doc_id", "start", "length", F.col("crc").alias("ids_crc32"), F.col("tokens").alias("doc_tokens"), "sequence_id", "offset")


def op10_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pack(spark.read.parquet(f"{sf_dir}/documents.parquet"))
