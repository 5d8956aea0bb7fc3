"""Exact top-k by inner product with multi-resolution segment statistics.

A vector is cut into segments; the mean and the deviation (norm of the centred part) of each segment
bound every inner product from above, and so the distance from below:
<q, c> <= sum over segments of length * mean_q * mean_c + dev_q * dev_c. Coarse segments come first; pairs whose
bound stays under the k-th best score so far go, finer segments judge the rest, and survivors get exact
integer scores. Query blocks meet candidate blocks in groups (query block, share of candidates), so neither
side has to fit one task and nothing is broadcast.

Defined results: vectors null or with null or non-finite components take no part; shorter vectors
count as padded with zeros; a query's own vec_id is no candidate for it; ties go to the smaller vec_id;
scores beyond 64 bits stop at the largest or smallest 64-bit value. Where a vec_id repeats, its least vector is
the query, and each of its rows is a candidate, so it may be found more than once.
"""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

#: Rows of a query block and of a candidate block: every candidate travels once per query block.
QUERIES, CANDIDATES = 16384, 1024
#: Queries of a block that travel in a row and meet a candidate block at a time.
TILE = 512
#: Segments per vector, coarse to fine.
LEVELS = (1, 4, 16)
_SCHEMA = "block string, ids binary, vectors binary, dims int"
_RESULT = "query_id long, vec_id long, score long"


def sound(v: str) -> Column:
    return F.col(v).isNotNull() & F.forall(F.col(v), lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) != float("inf")))


def _block(name: str, ids: list[int], vectors: list[np.ndarray]) -> pa.RecordBatch:
    """Rows sorted by vec_id; components that fit take 16 bits, which the number of bytes tells."""
    m = np.zeros((len(ids), max(map(len, vectors))))
    for i, v in enumerate(vectors):
        m[i, : len(v)] = v
    order = np.argsort(ids, kind="stable")
    m = np.floor(256 * m[order])
    if np.abs(m).max(initial=0) < 2**15:
        m = m.astype(np.int16)
    return pa.RecordBatch.from_pydict({"block": [name], "ids": [np.array(ids, np.int64)[order].tobytes()], "vectors": [m.tobytes()], "dims": pa.array([m.shape[1]], pa.int32())})


def _pack(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Scaled integer vectors, sorted by vec_id: TILE queries of one g, or CANDIDATES rows, to a row."""
    group, ids, vectors = None, [], []
    for batch in batches:
        groups = batch["g"].to_pylist()
        for g, i, v in zip(groups, batch["vec_id"].to_pylist(), batch["v"], strict=True):
            if ids and (g != group or len(ids) == (TILE if g >= 0 else CANDIDATES)):
                yield _block(str(group) if group >= 0 else f"{ids[0]}-{ids[-1]}", ids, vectors)
                ids, vectors = [], []
            group = g
            ids.append(i)
            vectors.append(v.values.to_numpy(zero_copy_only=False))
    if ids:
        yield _block(str(group) if group >= 0 else f"{ids[0]}-{ids[-1]}", ids, vectors)


def segments(m: np.ndarray, parts: int) -> tuple[np.ndarray, np.ndarray]:
    """Means times root length, and norms of the centred parts, of equal segments (zero-padded)."""
    size = max(1, -(-m.shape[1] // parts))
    m = np.pad(m, ((0, 0), (0, size * parts - m.shape[1]))).reshape(len(m), parts, size)
    mean = m.mean(2)
    return mean * math.sqrt(size), np.sqrt(((m - mean[:, :, None]) ** 2).sum(2))


def _widened(m: np.ndarray, dims: int) -> np.ndarray:
    return m if m.shape[1] == dims else np.pad(m, ((0, 0), (0, dims - m.shape[1])))


class Block:
    """Candidates with what bounds and scores them, made once for all queries that meet them."""

    def __init__(self, ids: np.ndarray, m: np.ndarray, dims: int, kind: type):
        self.ids, self.m = ids, _widened(m, dims).astype(kind)
        wide = self.m.astype(float)
        self.levels = [np.hstack(segments(wide, s)).T.astype(kind) for s in LEVELS]
        self.norm = math.sqrt((wide**2).sum(1).max(initial=0))


class Best:
    """The k best candidates so far of each query of a block."""

    def __init__(self, ids: np.ndarray, m: np.ndarray, k: int):
        self.ids, self.m, self.k = ids, m, k
        self.query, self.score, self.found = (np.empty(0, np.int64) for _ in range(3))
        self.least = np.full(len(ids), -np.inf)
        self.most = float(np.abs(m).max(initial=0))
        self.own: tuple[tuple[int, type], Block] | None = None

    def offer(self, ids: np.ndarray, m: np.ndarray, blocks: dict | None = None) -> None:
        """blocks keeps what other queries may use of these candidates."""
        dims = max(m.shape[1], self.m.shape[1])
        blocks = {} if blocks is None else blocks
        most = blocks.setdefault("most", float(np.abs(m).max(initial=0)))
        largest = self.most * most * max(dims, 1)
        kind = np.float32 if largest < 2**24 and max(self.most, most) < 2**24 else float  # sums of integers are exact below
        if (dims, kind) not in blocks:
            blocks[dims, kind] = Block(ids, m, dims, kind)
        c = blocks[dims, kind]
        if self.own is None or self.own[0] != (dims, kind):
            q = Block(self.ids, self.m, dims, kind)
            q.levels = [x.T for x in q.levels]
            self.own = (dims, kind), q
        q = self.own[1]
        # rounding moves a bound by a few units in the last place of the product of the norms
        slack = 1e-3 + (1e-5 if kind is np.float32 else 1e-9) * q.norm * c.norm
        least = (self.least - slack).astype(kind)
        some = np.arange(len(c.ids))  # candidates that a query may still want
        alive = None
        if not np.isneginf(least).all():
            for mine, theirs in zip(q.levels, c.levels, strict=True):
                alive = mine @ theirs[:, some] >= least[:, None]
                wanted = alive.any(0)
                if not wanted.any():
                    return
                some, alive = some[wanted], alive[:, wanted]
        ids = c.ids[some]
        if largest < 2**53:
            score = q.m @ c.m[some].T
            score[ids[None, :] == self.ids[:, None]] = -np.inf
            hit = score >= self.least[:, None]
            hit &= score > -np.inf
            if hit.sum() > 4 * self.k * len(self.ids) and len(ids) > self.k:
                hit &= score >= np.partition(score, -self.k, axis=1)[:, -self.k, None]
            i, j = np.nonzero(hit)
            score = score[i, j].astype(np.int64)
        else:
            other = ids[None, :] != self.ids[:, None]
            i, j = np.nonzero(other if alive is None else other & alive)
            exact = [sum(int(x) * int(y) for x, y in zip(q.m[a], c.m[some[b]], strict=True)) for a, b in zip(i, j, strict=True)]
            score = np.array([min(max(x, -(2**63)), 2**63 - 1) for x in exact], np.int64)
        if not len(i):
            return
        query = np.concatenate([self.query, i])
        score, found = np.concatenate([self.score, score]), np.concatenate([self.found, ids[j]])
        order = np.lexsort((found, np.where(score == -(2**63), 2**63 - 1, -score), query))
        query = query[order]
        rank = np.arange(len(query)) - np.searchsorted(query, query)
        keep = order[rank < self.k]
        self.query, self.score, self.found = query[rank < self.k], score[keep], found[keep]
        full = np.bincount(self.query, minlength=len(self.ids)) >= self.k
        low = np.full(len(self.ids), np.inf)
        np.minimum.at(low, self.query, self.score.astype(float))
        self.least = np.where(full, low, -np.inf)

    def rows(self) -> pa.RecordBatch:
        return pa.RecordBatch.from_pydict({"query_id": pa.array(self.ids[self.query]), "vec_id": pa.array(self.found), "score": pa.array(self.score)})


def _search(batches: Iterator[pa.RecordBatch], k: int) -> Iterator[pa.RecordBatch]:
    """Rows come group by group, those of queries (no candidate block name) first."""
    best: list[Best] = []
    group = None
    for batch in batches:
        for n in range(batch.num_rows):  # row by row: a batch may be large, its values stay where they are
            q, share, candidates, ids, raw, dims = (batch[c][n] for c in ("q", "share", "block", "ids", "vectors", "dims"))
            ids = np.frombuffer(ids.as_buffer(), np.int64)
            raw = raw.as_buffer()
            m = np.frombuffer(raw, np.int16 if raw.size == 2 * len(ids) * dims.as_py() else np.float64).reshape(len(ids), dims.as_py())
            if group != (q.as_py(), share.as_py()):
                for b in best:
                    yield b.rows()
                group, best = (q.as_py(), share.as_py()), []
            if not candidates.is_valid:
                best.append(Best(ids.copy(), m.copy(), k))
            else:
                blocks: dict = {}
                for b in best:
                    b.offer(ids, m, blocks)
    for b in best:
        yield b.rows()


def top_k(queries: DataFrame, candidates: DataFrame, k: int = 5) -> DataFrame:
    """query_id, rank, vec_id, score of each query's k best candidates; both sides have (vec_id, embedding)."""
    spark = candidates.sparkSession
    v = F.col("embedding").cast("array<double>").alias("v")
    queries = queries.where(sound("embedding") & F.col("vec_id").isNotNull()).groupBy("vec_id").agg(F.min(v).alias("v"))
    groups = max(1, math.ceil(queries.count() / QUERIES))
    tasks = int(spark.conf.get("spark.sql.shuffle.partitions"))
    shares = max(1, math.ceil(4 * tasks / groups))
    dealt = queries.withColumn("g", F.pmod(F.xxhash64("vec_id"), F.lit(groups)).cast("int"))
    packed = dealt.repartition(groups, "g").sortWithinPartitions("g").mapInArrow(_pack, _SCHEMA)
    q = packed.select(F.col("block").cast("int").alias("q"), F.explode(F.sequence(F.lit(0), F.lit(shares - 1))).alias("share"), F.lit(None).cast("string").alias("block"), "ids", "vectors", "dims")
    c = candidates.where(sound("embedding") & F.col("vec_id").isNotNull()).select("vec_id", v, F.lit(-1).alias("g")).mapInArrow(_pack, _SCHEMA)
    c = c.withColumn("share", F.pmod(F.xxhash64("block"), F.lit(shares)).cast("int"))
    c = c.withColumn("q", F.explode(F.sequence(F.lit(0), F.lit(groups - 1))))
    met = q.unionByName(c).repartition(groups * shares, "q", "share").sortWithinPartitions("q", "share", F.col("block").asc_nulls_first())
    found = met.mapInArrow(lambda it: _search(it, k), _RESULT)
    rank = F.row_number().over(Window.partitionBy("query_id").orderBy(F.desc("score"), "vec_id"))
    return found.withColumn("rank", rank).where(F.col("rank") <= k).select("query_id", "rank", "vec_id", "score")


def op6_topk(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = spark.read.parquet(f"{sf_dir}/embeddings.parquet").select("vec_id", "embedding")
    return top_k(rows.where("vec_id % 50 = 0"), rows)


OP6_SQL = """
WITH v AS (
  SELECT vec_id, list_transform(embedding, lambda x: CAST(floor(256 * CAST(x AS DOUBLE)) AS BIGINT)) AS e FROM embeddings
  WHERE embedding IS NOT NULL AND len(list_filter(embedding, lambda x: x IS NULL OR NOT isfinite(x))) = 0),
s AS (
  SELECT q.vec_id AS query_id, c.vec_id, CAST(list_sum(list_transform(list_zip(q.e, c.e), lambda p: p[1] * p[2])) AS BIGINT) AS score
  FROM v q JOIN v c ON q.vec_id % 50 = 0 AND c.vec_id <> q.vec_id),
r AS (SELECT query_id, CAST(row_number() OVER (PARTITION BY query_id ORDER BY score DESC, vec_id) AS INTEGER) AS rank, vec_id, score FROM s)
SELECT * FROM r WHERE rank <= 5
"""
