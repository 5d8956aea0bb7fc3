"""Near-duplicates by circulant MinHash.

A document is its set of word shingles. One permutation scatters shingles over a universe; a second one
is read at ROWS * BANDS circularly shifted places, which gives all signature coordinates. Documents
that agree in a whole band are candidates, and every link is confirmed by the exact Jaccard
similarity of full sets.

Equal sets first collapse to one representative, so copies never multiply. Then each band bucket links
its members to the one with most company (as many pairs as members), links are verified and joined
to components, and only buckets that still hold several components are searched for links across them, block by
block, exactly. Links inside a component cannot change the result, so none is lost.

Defined results: texts without words have the empty set and are linked with nothing. Null doc_ids are
linked with nothing and stay, with a null component. Rows that repeat a doc_id belong together, and a link of any
of their texts is a link of all of them.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .common import BLANK, LOWER, by_ids, held, materialize, mix64, slices, tidy, utf8, words
from .links import components

#: 25 bands of 5: a pair at 0.85 is missed with probability 4e-7, at 0.8 with 5e-5.
BANDS, ROWS = 25, 5
#: Places of the permuted universe.
UNIVERSE = 1 << 20
#: Documents of a block; two blocks are compared at a time.
BLOCK = 256
#: Bytes of text that are shingled at a time.
SLICE = 1 << 20


def permutations() -> tuple[np.ndarray, np.ndarray]:
    """The scattering permutation, and all windows of the other one over the closed circle."""

    def make() -> tuple[np.ndarray, np.ndarray]:
        rng = np.random.Generator(np.random.PCG64(20240229))
        scatter = rng.permutation(UNIVERSE).astype(np.uint32)
        circle = rng.permutation(UNIVERSE).astype(np.uint32)
        return scatter, np.lib.stride_tricks.sliding_window_view(np.concatenate([circle, circle[: BANDS * ROWS]]), BANDS * ROWS)

    return held("permutations", make)


def shingle_sets(text: pa.Array, size: int) -> list[np.ndarray]:
    """Sorted distinct 64-bit hashes of each text's shingles of `size` words, or of all words if fewer."""
    data, off = utf8(text)
    h, at = words(data, off, BLANK, LOWER)
    h = mix64(h)
    out = []
    grams = np.zeros(max(len(h) - size + 1, 0), np.uint64)
    for k in range(size):
        grams = grams * np.uint64(0x9E3779B97F4A7C15) + h[k : k + len(grams)]
    grams = mix64(grams)
    for a, b in zip(at.tolist(), at[1:].tolist(), strict=False):
        if b - a >= size:
            out.append(np.unique(grams[a : b - size + 1]))
        elif b > a:
            short = np.array([b - a], np.uint64)
            for k in range(a, b):
                short = mix64(short * np.uint64(31) ^ h[k : k + 1])
            out.append(short)
        else:
            out.append(np.empty(0, np.uint64))
    return out


def signature(s: np.ndarray) -> np.ndarray:
    scatter, windows = permutations()
    place = scatter[(s & np.uint64(UNIVERSE - 1)).astype(np.int64)]
    low = np.full(BANDS * ROWS, np.iinfo(np.uint32).max, np.uint32)
    for a in range(0, len(place), 4096):
        np.minimum(low, windows[place[a : a + 4096]].min(0), out=low)
    return low


def _features(batches: Iterator[pa.RecordBatch], size: int) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        for a, b in slices(batch["text"], SLICE):
            sets = shingle_sets(batch["text"][a:b], size)
            sig = np.stack([signature(s) for s in sets])
            bands = sig.reshape(len(sets), BANDS, ROWS).astype(np.uint64)
            key = np.zeros((len(sets), BANDS), np.uint64)
            for k in range(ROWS):
                key = mix64(key * np.uint64(31) + bands[:, :, k])
            total = lambda salt: np.array([mix64(s ^ np.uint64(salt)).sum(dtype=np.uint64) for s in sets]).view(np.int64)
            yield pa.RecordBatch.from_pydict({
                "doc_id": batch["doc_id"][a:b], "n": pa.array([len(s) for s in sets], pa.int64()), "s": pa.array(total(0)), "t": pa.array(total(0x5BD1E995)),
                "bands": pa.ListArray.from_arrays(pa.array(np.arange(0, len(sets) * BANDS + 1, BANDS, np.int32)), pa.array(key.view(np.int64).ravel())),
            })
        tidy()


def _sets(batches: Iterator[pa.RecordBatch], size: int) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        for a, b in slices(batch["text"], SLICE):
            sets = shingle_sets(batch["text"][a:b], size)
            at = np.cumsum([0, *map(len, sets)]).astype(np.int32)
            lists = pa.ListArray.from_arrays(pa.array(at), pa.array(np.concatenate(sets).view(np.int64)))
            yield pa.RecordBatch.from_arrays([batch["doc_id"][a:b], lists], ["doc_id", "shingles"])
        tidy()


def full_sets(docs: DataFrame, ids: DataFrame, size: int) -> DataFrame:
    """(doc_id, shingles) of the documents whose ids are given, as arrays of hashes."""
    rows = by_ids(docs, ids).withColumn("h", F.xxhash64("text")).dropDuplicates(["doc_id", "h"]).drop("h")
    return rows.mapInArrow(lambda it: _sets(it, size), "doc_id long, shingles array<long>")


def confirmed(docs: DataFrame, pairs: DataFrame, size: int, percent: int) -> DataFrame:
    """The pairs (a, b) whose full shingle sets reach the similarity."""
    pairs = materialize(pairs)
    ids = materialize(pairs.select(F.explode(F.array("a", "b")).alias("doc_id")).distinct())
    sets = materialize(full_sets(docs, ids, size))
    x = sets.select(F.col("doc_id").alias("a"), F.col("shingles").alias("x"))
    y = sets.select(F.col("doc_id").alias("b"), F.col("shingles").alias("y"))
    rows = pairs.join(x, "a").join(y, "b").withColumn("both", F.size(F.array_intersect("x", "y")))
    return rows.where(100 * F.col("both") >= percent * (F.size("x") + F.size("y") - F.col("both"))).select("a", "b").distinct()


def settled(doc: np.ndarray, component: np.ndarray, side: np.ndarray, sets: list[np.ndarray], percent: int) -> tuple[list[int], list[int]]:
    """Links that join different components of two blocks: one per union, found by exact intersections.

    side is 0 or 1 by block; with one side only, its members are compared with each other.
    """
    n = np.array([len(s) for s in sets])
    who = np.repeat(np.arange(len(sets)), n)
    known, where, times = np.unique(np.concatenate(sets), return_inverse=True, return_counts=True)
    shared = times[where] > 1
    who, where = who[shared], (np.cumsum(times > 1) - 1)[where[shared]]
    rows, cols = (np.flatnonzero(side == 0), np.flatnonzero(side == side.max()))
    both = np.zeros((len(rows), len(cols)), np.float32)
    order = np.argsort(where, kind="stable")
    who, where = who[order], where[order]
    for a in range(0, int(times.size and (times > 1).sum()), 8192):
        part = slice(*np.searchsorted(where, [a, a + 8192]))
        x = np.zeros((len(sets), 8192), np.float32)
        x[who[part], where[part] - a] = 1
        both += x[rows] @ x[cols].T
    link = 100 * both >= percent * (n[rows][:, None] + n[cols][None, :] - both)
    link &= component[rows][:, None] != component[cols][None, :]
    root = {}

    def find(c: int) -> int:
        while root.setdefault(c, c) != c:
            root[c] = c = root[root[c]]
        return c

    left, right = [], []
    for i, j in zip(*(x.tolist() for x in np.nonzero(link)), strict=True):
        a, b = find(int(component[rows[i]])), find(int(component[cols[j]]))
        if a != b:
            root[max(a, b)] = min(a, b)
            left.append(int(doc[rows[i]]))
            right.append(int(doc[cols[j]]))
    return left, right


def _settle(batches: Iterator[pa.RecordBatch], percent: int) -> Iterator[pa.RecordBatch]:
    """Rows come by pair of blocks, each block with at most about BLOCK members."""

    def finish(rows: list[tuple]) -> pa.RecordBatch:
        doc, component, side = (np.array([r[k] for r in rows], np.int64) for k in (0, 1, 2))
        left, right = settled(doc, component, side, [r[3] for r in rows], percent)
        return pa.RecordBatch.from_arrays([pa.array(left, pa.int64()), pa.array(right, pa.int64())], ["a", "b"])

    key, rows = None, []
    for batch in batches:
        lists = batch["shingles"]
        at, flat = lists.offsets.to_numpy() - lists.offsets[0].as_py(), lists.flatten().to_numpy()
        sets = (flat[a:b].copy() for a, b in zip(at.tolist(), at[1:].tolist(), strict=False))
        for r in zip(*(batch[c].to_pylist() for c in ("first", "second", "doc_id", "component", "side")), sets, strict=True):
            if r[:2] != key:
                if len(rows) > 1:
                    yield finish(rows)
                key, rows = r[:2], []
            rows.append(r[2:])
    if len(rows) > 1:
        yield finish(rows)


def across(docs: DataFrame, open_: DataFrame, size: int, percent: int) -> DataFrame:
    """Links between components that meet in a bucket; open_ has band, key, lead, members, doc_id, component.

    Every document has its home with the leader of its largest open bucket, cut into blocks by hash: the buckets
    of one large group mostly have one leader. Blocks that meet in a bucket, and hold more than one component, are
    compared pair by pair: sets travel once per partner block and only links that join components leave a task,
    never candidate pairs. Blocks within one component never meet, so a large group costs what lies beside it.
    """
    home = F.max_by("lead", F.struct("members", "band", "key")).alias("home")
    homes = materialize(open_.groupBy("doc_id", "component").agg(home))
    for _ in range(2):  # leaders of one group move in with the one that leads them
        lead = homes.select(F.col("doc_id").alias("home"), F.col("home").alias("above"))
        homes = materialize(homes.join(lead, "home", "left").select("doc_id", "component", F.coalesce("above", "home").alias("home")))
    # components that fill blocks have blocks of their own, which needn't meet each other; the others share blocks
    own = homes.groupBy("home", "component").agg(F.count(F.lit(1)).alias("size")).withColumn("apart", F.when(F.col("size") >= BLOCK, F.col("component")))
    sizes = materialize(own.withColumn("size", F.sum("size").over(Window.partitionBy("home", "apart"))))
    share = F.pmod(F.xxhash64("doc_id"), F.ceil(F.col("size") / BLOCK))
    homes = materialize(homes.join(sizes, ["home", "component"]).select("doc_id", "component", F.xxhash64("home", "apart", share).alias("block")))
    spans = homes.groupBy("block").agg(F.min("component").alias("least"), F.max("component").alias("most"))
    met = open_.select("band", "key", "doc_id").join(homes, "doc_id").select("band", "key", "block").distinct()
    met = materialize(met.join(spans, "block"))
    x, y = (met.select("band", "key", F.col("block").alias(n), F.col("least").alias(f"{n}_least"), F.col("most").alias(f"{n}_most")) for n in ("first", "second"))
    pairs = x.join(y, ["band", "key"]).where("first <= second AND least(first_least, second_least) < greatest(first_most, second_most)").select("first", "second").distinct()
    pairs = materialize(pairs.select("first", "second"))
    ends = pairs.select("first", "second", F.col("first").alias("block"), F.lit(0).alias("side"))
    ends = ends.unionByName(pairs.where("first <> second").select("first", "second", F.col("second").alias("block"), F.lit(1).alias("side")))
    wanted = homes.join(materialize(ends.select("block").distinct()), "block", "left_semi")
    ids = materialize(wanted.select("doc_id").distinct())
    rows = wanted.join(full_sets(docs, ids, size), "doc_id").join(ends, "block")
    rows = rows.repartition(int(docs.sparkSession.conf.get("spark.sql.shuffle.partitions")), "first", "second").sortWithinPartitions("first", "second")
    return rows.select("first", "second", "doc_id", "component", "side", "shingles").mapInArrow(lambda it: _settle(it, percent), "a long, b long")


def _labelled(links: DataFrame) -> DataFrame:
    """(doc_id, component) of every document that has a link."""
    return components(links).select(F.col("node").alias("doc_id"), "component")


def near_groups(docs: DataFrame, size: int = 5, percent: int = 80) -> DataFrame:
    """doc_id, n_shingles, component_id and kept for each row of docs (doc_id, text)."""
    docs = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text")
    rows = materialize(docs.mapInArrow(lambda it: _features(it, size), "doc_id long, n long, s long, t long, bands array<long>"))
    known = rows.where("n > 0 AND doc_id IS NOT NULL")
    same = materialize(known.groupBy("n", "s", "t").agg(F.min("doc_id").alias("rep")))
    reps = known.join(same.select(F.col("rep").alias("doc_id")), "doc_id", "left_semi")
    keys = reps.select("doc_id", F.posexplode("bands").alias("band", "key"))
    shared = keys.groupBy("band", "key").agg(F.min("doc_id").alias("least"), F.max("doc_id").alias("last"), F.count(F.lit(1)).alias("members"))
    shared = materialize(shared.where("least < last").drop("least", "last"))
    members = materialize(keys.join(shared, ["band", "key"]).distinct())
    degrees = materialize(members.groupBy("doc_id").agg(F.sum("members").alias("degree")))
    leads = members.join(degrees, "doc_id").groupBy("band", "key").agg(F.max_by("doc_id", F.struct("degree", -F.col("doc_id"))).alias("lead"))
    members = materialize(members.join(materialize(leads), ["band", "key"]))
    stars = members.where("doc_id <> lead").select(F.col("lead").alias("a"), F.col("doc_id").alias("b")).distinct()
    links = materialize(confirmed(docs, stars, size, percent))
    found = materialize(_labelled(links))

    placed = members.join(found, "doc_id", "left").withColumn("component", F.coalesce("component", "doc_id"))
    placed = materialize(placed)
    mixed = materialize(placed.groupBy("band", "key").agg(F.min("component").alias("least"), F.max("component").alias("most")).where("least < most").select("band", "key"))
    more = materialize(across(docs, materialize(placed.join(mixed, ["band", "key"])), size, percent))
    if not more.isEmpty():
        found = materialize(_labelled(links.unionByName(more)))

    final = same.join(found, same["rep"] == found["doc_id"], "left").select("n", "s", "t", F.coalesce("component", "rep").alias("class"))
    final = materialize(final)
    component = F.when(F.col("doc_id").isNotNull(), F.coalesce("class", "doc_id"))
    out = rows.select("doc_id", "n", "s", "t").join(final, ["n", "s", "t"], "left").withColumn("component_id", component)
    return out.select("doc_id", F.col("n").alias("n_shingles"), "component_id", F.col("doc_id").eqNullSafe(F.col("component_id")).alias("kept"))


def op7_minhash_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_groups(spark.read.parquet(f"{sf_dir}/documents.parquet"), size=3, percent=85)


OP7_SQL = r"""
WITH RECURSIVE words AS (
  SELECT doc_id, list_filter(regexp_split_to_array(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[\x20\x09-\x0D]+'), lambda w: w <> '') AS w
  FROM documents),
sets AS (
  SELECT doc_id, CASE WHEN len(w) = 0 THEN [] WHEN len(w) < 3 THEN [array_to_string(w, ' ')]
    ELSE list_distinct(list_transform(range(1, len(w) - 1), lambda i: w[i] || ' ' || w[i + 1] || ' ' || w[i + 2])) END AS s
  FROM words),
shingles AS (SELECT doc_id, unnest(s) AS g FROM sets),
shared AS (
  SELECT x.doc_id AS a, y.doc_id AS b, count(*) AS hits FROM shingles x JOIN shingles y ON x.g = y.g AND x.doc_id < y.doc_id GROUP BY ALL),
links AS (
  SELECT a, b FROM shared JOIN sets x ON x.doc_id = a JOIN sets y ON y.doc_id = b
  WHERE 100 * hits >= 85 * (len(x.s) + len(y.s) - hits)),
edges AS (SELECT a, b FROM links UNION ALL SELECT b, a FROM links),
reach(node, other) AS (
  SELECT DISTINCT a, a FROM edges UNION SELECT r.node, e.b FROM reach r JOIN edges e ON e.a = r.other),
least AS (SELECT node, min(other) AS component FROM reach GROUP BY node)
SELECT s.doc_id, CAST(len(s.s) AS BIGINT) AS n_shingles, coalesce(component, s.doc_id) AS component_id, coalesce(component, s.doc_id) = s.doc_id AS kept
FROM sets s LEFT JOIN least ON node = s.doc_id
"""
