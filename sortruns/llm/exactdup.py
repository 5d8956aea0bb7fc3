"""Exact duplicates by composable polynomial fingerprints.

A text's UTF-8 bytes are cut into chunks; the chunk hashes, all computed side by side, combine by
H(AB) = H(A) * base ** len(B) + H(B) for each of four (prime, base) pairs. Equal fingerprints and
byte counts only nominate: every nominee is compared chunk by chunk with the row that would stay, rows without an
id or with the staying id by 120 bits of their digests, and groups with a false nominee are formed again from the
texts themselves.

Defined results: null text equals empty text. The largest doc_id of equal texts stays; rows that repeat
that doc_id all count as staying. A null doc_id never stays beside another row of its group.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import by_ids, materialize, slices, tidy, utf8

#: Primes below 2 ** 31 and a base for each.
PRIMES = (2147483647, 2147483629, 2147483587, 2147483579)
BASES = (911382323, 972663749, 1356843427, 1763284549)
#: Bytes of a chunk; byte * power * CHUNK stays below 2 ** 53, so float64 products are exact.
CHUNK = 1024
#: Bytes compared at a time when nominees are verified.
COMPARED = 1 << 16
#: Members of a group that share one copy of the staying text when they are verified.
SHARE = 256
#: Groups of equal texts that are broadcast at most (about 48 bytes each); beyond that rows are shuffled to them.
BROADCAST_GROUPS = 200_000


def chunk_hashes(data: np.ndarray, off: np.ndarray, primes=PRIMES, bases=BASES) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Hashes of all chunks of all rows: (chunk, pair) array, row of each chunk, bytes of each chunk."""
    n = np.diff(off)
    parts = -(-n // CHUNK)
    row = np.repeat(np.arange(len(n)), parts)
    nth = np.arange(len(row)) - np.repeat(np.cumsum(parts) - parts, parts)
    start = off[row] + nth * CHUNK
    size = np.minimum(CHUNK, off[row + 1] - start)
    weight = np.array([[pow(b, CHUNK - 1 - i, p) for b, p in zip(bases, primes, strict=True)] for i in range(CHUNK)], np.float64)
    out = np.empty((len(row), len(primes)), np.int64)
    for a in range(0, len(row), 1024):
        at = start[a : a + 1024, None] + np.arange(CHUNK) - (CHUNK - size[a : a + 1024, None])  # right-aligned
        block = np.where(at >= start[a : a + 1024, None], data[np.maximum(at, 0)], 0).astype(np.float64)
        out[a : a + 1024] = (block @ weight).astype(np.int64) % np.array(primes)
    return out, row, size


def combine(left: np.ndarray, right: np.ndarray, right_bytes: np.ndarray, primes=PRIMES, bases=BASES) -> np.ndarray:
    """Fingerprints of the concatenations of byte strings with these fingerprints."""
    shift = np.ones_like(left)
    for k, (p, b) in enumerate(zip(primes, bases, strict=True)):
        square, e = b % p, np.array(right_bytes, np.int64)
        while e.any():
            shift[:, k] = np.where(e & 1, shift[:, k] * square % p, shift[:, k])
            square, e = square * square % p, e >> 1
    return (left * shift + right) % np.array(primes)


def fingerprints(data: np.ndarray, off: np.ndarray, primes=PRIMES, bases=BASES) -> np.ndarray:
    """(row, pair) fingerprints: neighbours combine pairwise, so a row of c chunks takes log2(c) rounds."""
    hashes, row, size = chunk_hashes(data, off, primes, bases)
    while len(row) and (row[1:] == row[:-1]).any():
        first = np.r_[True, row[1:] != row[:-1]]
        nth = np.arange(len(row)) - np.maximum.accumulate(np.where(first, np.arange(len(row)), 0))
        left = np.flatnonzero(nth % 2 == 0)
        paired = left[(left + 1 < len(row)) & (row[np.minimum(left + 1, len(row) - 1)] == row[left])]
        hashes[paired] = combine(hashes[paired], hashes[paired + 1], size[paired + 1], primes, bases)
        size[paired] += size[paired + 1]
        hashes, row, size = hashes[left], row[left], size[left]
    out = np.zeros((len(off) - 1, len(primes)), np.int64)
    out[row] = hashes
    return out


def fingerprint(text: Column | str, primes=PRIMES, bases=BASES) -> Column:
    """Struct (n, a, b): byte count and the four residues as two 64-bit integers."""

    @F.arrow_udf("n long, a long, b long")
    def polynomial(text: pa.Array) -> pa.Array:
        sizes, found = [], []
        for x, y in slices(text, 1 << 20):
            data, off = utf8(text[x:y])
            f = fingerprints(data, off, primes, bases)
            sizes.append(np.diff(off))
            found.append(np.stack([f[:, 0] << 31 | f[:, 1], f[:, 2] << 31 | f[:, 3]], 1))
        tidy()
        f = np.concatenate(found) if found else np.empty((0, 2), np.int64)
        return pa.StructArray.from_arrays([pa.array(np.concatenate(sizes) if sizes else np.empty(0, np.int64)), pa.array(f[:, 0]), pa.array(f[:, 1])], ["n", "a", "b"])

    return polynomial(text)


def chunks(text: Column) -> Column:
    """The text's bytes as an array of pieces."""
    raw = F.coalesce(text, F.lit("")).cast("binary")
    last = F.floor(F.greatest(F.octet_length(raw) - 1, F.lit(0)) / COMPARED).cast("int")
    return F.transform(F.sequence(F.lit(0), last), lambda i: F.substring(raw, i * COMPARED + 1, F.lit(COMPARED)))


def false_groups(docs: DataFrame, members: DataFrame) -> DataFrame:
    """Keys (n, a, b) of groups in which some text differs from the staying row's text."""
    most = (F.col("group_size") / SHARE).cast("long")
    ids = materialize(members.select(F.explode(F.array("doc_id", "keep_id")).alias("doc_id")).distinct())
    texts = by_ids(docs.select("doc_id", "text"), ids)
    mine = texts.join(members.where("doc_id <> keep_id").withColumn("share", F.pmod(F.xxhash64("doc_id"), most + 1)), "doc_id")
    mine = mine.select("keep_id", "share", "n", "a", "b", F.posexplode(chunks(F.col("text"))).alias("nth", "mine"))
    stays = members.groupBy("keep_id").agg(F.max("group_size").alias("group_size"))
    stays = texts.dropDuplicates(["doc_id"]).join(stays, F.col("doc_id") == F.col("keep_id"))
    stays = stays.select("keep_id", "text", F.explode(F.sequence(F.lit(0).cast("long"), most)).alias("share"))
    stays = stays.select("keep_id", "share", F.posexplode(chunks(F.col("text"))).alias("nth", "theirs"))
    return mine.join(stays, ["keep_id", "share", "nth"]).where("mine <> theirs").select("n", "a", "b").distinct()


def exact_groups(docs: DataFrame, primes=PRIMES, bases=BASES) -> DataFrame:
    """For each row of docs: doc_id, keep_id, group_size, kept, text_sha256."""
    rows = docs.select("doc_id", F.sha2(F.coalesce("text", F.lit("")).cast("binary"), 256).alias("text_sha256"), fingerprint("text", primes, bases).alias("f"))
    rows = materialize(rows.select("doc_id", "text_sha256", "f.n", "f.a", "f.b"))
    part = lambda at: F.conv(F.substring("text_sha256", at, 15), 16, 10).cast("long")
    groups = rows.groupBy("n", "a", "b").agg(F.max("doc_id").alias("keep_id"), F.count(F.lit(1)).alias("group_size"), *(f(part(at)).alias(f"{n}{at}") for at in (1, 16) for n, f in (("x", F.min), ("y", F.max))))
    groups = groups.where("group_size > 1").select("n", "a", "b", "keep_id", "group_size", F.expr("x1 <> y1 OR x16 <> y16").alias("mixed"))
    groups = materialize(groups)
    mixed = groups.where("mixed").select("n", "a", "b")
    small = groups.limit(BROADCAST_GROUPS + 1).count() <= BROADCAST_GROUPS
    groups = groups.drop("mixed")
    members = materialize(rows.select("doc_id", "n", "a", "b").join(F.broadcast(groups) if small else groups, ["n", "a", "b"]))
    wrong = materialize(false_groups(docs, members).union(mixed).distinct())
    right = groups.join(wrong, ["n", "a", "b"], "left_anti")
    found = rows.join(F.broadcast(right) if small else right, ["n", "a", "b"], "left")
    if not wrong.isEmpty():
        doubtful = materialize(rows.join(wrong, ["n", "a", "b"], "left_semi").select("text_sha256").distinct())
        texts = docs.select("doc_id", F.coalesce("text", F.lit("")).alias("text")).withColumn("text_sha256", F.sha2(F.col("text").cast("binary"), 256))
        texts = by_ids(texts, doubtful, "text_sha256")
        right = texts.groupBy("text").agg(F.max("doc_id").alias("keep_id"), F.count(F.lit(1)).alias("group_size"))
        again = texts.join(right, "text").select("doc_id", "text_sha256", "keep_id", "group_size")
        sure = found.join(wrong, ["n", "a", "b"], "left_anti").select("doc_id", "text_sha256", "keep_id", "group_size")
        found = sure.unionByName(again)
    keep = F.coalesce("keep_id", "doc_id")
    return found.select("doc_id", keep.alias("keep_id"), F.coalesce("group_size", F.lit(1)).cast("long").alias("group_size"), F.col("doc_id").eqNullSafe(keep).alias("kept"), "text_sha256")


def op2_exact_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return exact_groups(spark.read.parquet(f"{sf_dir}/documents.parquet"))


OP2_SQL = """
SELECT doc_id, max(doc_id) OVER (PARTITION BY coalesce(text, '')) AS keep_id,
       count(*) OVER (PARTITION BY coalesce(text, '')) AS group_size,
       doc_id = max(doc_id) OVER (PARTITION BY coalesce(text, '')) AS kept,
       sha256(coalesce(text, '')) AS text_sha256
FROM documents
"""
