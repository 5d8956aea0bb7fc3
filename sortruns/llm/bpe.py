"""Byte-level BPE by a global shuffle of distinct words.

A first pass cuts every text into pre-tokens. Their positions are kept as numbers of the words of their
chunk of texts, and each chunk sends each distinct word once, to the bucket of its hash. A bucket
encodes each of its words once for the whole corpus and answers every chunk with the ids of its words.
Chunks join the answers back, put ids in the order of the positions, and decode by the token-byte table.

Texts cross the network once, as packed word numbers; a frequent word crosses once per chunk. The explode and
the joins of the method are thus done on packed chunks, whose rows are opaque to Spark: one row per word would
move some ten times the input. Both passes have to see the same chunks, so input that isn't a plain scan is
checkpointed first.
Defined results: null text is as empty text, with no ids; repeated rows are encoded alike.
"""

from __future__ import annotations

import base64
import hashlib
from collections.abc import Iterator

import numpy as np
from sortruns import _tokenizer_assets
import pyarrow as pa
import regex
import tiktoken
import zstandard
from pyspark.sql import DataFrame, SparkSession

from .common import held, materialize, prefix_hash, range_hash, slices, utf8

VOCABULARY = "byte_bpe_multi_50k.tiktoken"
#: Bytes of text in a chunk; a chunk's words, numbers and ids are in memory together.
CHUNK_BYTES = 8 << 20
#: Bytes of input for which one bucket of words is planned.
BUCKET_INPUT = 32 << 20


def encoder(path: str, pattern: str = _tokenizer_assets.PATTERN):
    """The encoder of single words, the pre-tokeniser, and the bytes of each id with their offsets."""

    def make() -> tuple:
        with open(path, "rb") as f:
            ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, f)}
        whole = tiktoken.Encoding("word", pat_str=r"(?s:.+)", mergeable_ranks=ranks, special_tokens={})
        table = [b""] * (max(ranks.values()) + 1)
        for token, k in ranks.items():
            table[k] = token
        split = regex.compile(pattern.replace(r"[^\s", r"[^\p{White_Space}").replace(r"\S", r"\P{White_Space}").replace(r"\s", r"\p{White_Space}"))
        return whole, split, np.frombuffer(b"".join(table), np.uint8), np.cumsum([0, *map(len, table)])

    return held(("words", path, pattern), make)


def _gather(flat: np.ndarray, at: np.ndarray, which: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Concatenated pieces flat[at[w] : at[w + 1]] for each w of which, and their offsets."""
    size = (at[1:] - at[:-1])[which]
    off = np.concatenate([[0], np.cumsum(size)])
    return flat[np.arange(off[-1]) + np.repeat(at[which] - off[:-1], size)], off


def _planes(x: np.ndarray) -> bytes:
    """Integers below 2 ** 32 by bytes of equal weight, which compress well."""
    return zstandard.compress(np.ascontiguousarray(x.astype("<u4").view(np.uint8).reshape(-1, 4).T).tobytes(), 1)


def _unplanes(raw: bytes) -> np.ndarray:
    return np.ascontiguousarray(np.frombuffer(zstandard.decompress(raw), np.uint8).reshape(4, -1).T).view("<u4").ravel()


def _packed(data: np.ndarray, off: np.ndarray, which: np.ndarray) -> bytes:
    flat, at = _gather(data, off, which)
    return zstandard.compress(np.array([len(which), *np.diff(at)], "<u4").tobytes() + flat.tobytes(), 1)


def _unpacked(raw: bytes) -> list[bytes]:
    raw = zstandard.decompress(raw)
    n = int(np.frombuffer(raw, "<u4", 1)[0])
    at = np.cumsum([4 + 4 * n, *np.frombuffer(raw, "<u4", n, 4)]).tolist()
    return [raw[a:b] for a, b in zip(at, at[1:], strict=False)]


_ROWS = pa.schema([("chunk", pa.string()), ("bucket", pa.int32()), ("payload", pa.binary())])


def _chunks(batches: Iterator[pa.RecordBatch], path: str, buckets: int, ask: bool) -> Iterator[pa.RecordBatch]:
    """For each chunk of texts its distinct words by bucket (ask), or one row (bucket -1) with doc_ids,
    word numbers, and the place of each word among the words that were asked for."""
    split = encoder(path)[1]
    for batch in batches:
        for a, b in slices(batch["text"], CHUNK_BYTES):
            text, ids = batch["text"][a:b], batch["doc_id"][a:b]
            frame = pa.BufferOutputStream()
            found = [split.findall(t) if t else () for t in text.to_pylist()]
            sizes = pa.array([len(f) for f in found], pa.int64())
            with pa.ipc.new_stream(frame, pa.schema([("doc_id", ids.type), ("n", pa.int64())])) as w:
                w.write_batch(pa.record_batch([ids, sizes], ["doc_id", "n"]))
            rows = frame.getvalue().to_pybytes()
            # chunks of equal content may share a name: their rows answer to the same words, so each row is whole by itself
            name = hashlib.blake2b(rows + utf8(text)[0].tobytes(), digest_size=16).hexdigest()
            words = pa.array([w for f in found for w in f], pa.string()).dictionary_encode()
            data, off = utf8(words.dictionary)
            at = (range_hash(prefix_hash(data), off[:-1], off[1:]) % np.uint64(buckets)).astype(np.int64)
            order = np.argsort(at, kind="stable")
            if not ask:
                number = words.indices.to_numpy()
                body = [zstandard.compress(rows, 1), _planes(number), _planes(np.argsort(order))]
                head = np.array([len(body[0]), len(body[1])], "<u8").tobytes()
                yield pa.RecordBatch.from_pydict({"chunk": [name], "bucket": [-1], "payload": [head + b"".join(body)]}, _ROWS)
                continue
            out = {"chunk": [], "bucket": [], "payload": []}
            bounds = np.searchsorted(at[order], np.arange(buckets + 1))
            for k in np.flatnonzero(np.diff(bounds)).tolist():
                out["chunk"].append(name)
                out["bucket"].append(k)
                out["payload"].append(_packed(data, off, order[bounds[k] : bounds[k + 1]]))
            yield pa.RecordBatch.from_pydict(out, _ROWS)


def _encode(batches: Iterator[pa.RecordBatch], path: str) -> Iterator[pa.RecordBatch]:
    """Rows come bucket by bucket; each distinct word of a bucket is encoded once."""
    whole = encoder(path)[0]
    bucket, known = None, {}
    for batch in batches:
        for chunk, k, raw in zip(*(batch[c].to_pylist() for c in ("chunk", "bucket", "payload")), strict=True):
            if k != bucket:
                bucket, known = k, {}
            words = _unpacked(raw)
            new = [w for w in words if w not in known]
            for w, ids in zip(new, whole.encode_ordinary_batch([w.decode() for w in new], num_threads=1), strict=True):
                known[w] = np.array(ids, "<u4")
            ids = [known[w] for w in words]
            yield pa.RecordBatch.from_pydict({"chunk": [chunk], "bucket": [k], "payload": [_planes(np.concatenate([np.array([len(ids), *map(len, ids)], "<u4"), *ids]))]}, _ROWS)


def _reassemble(batches: Iterator[pa.RecordBatch], path: str, with_ids: bool) -> Iterator[pa.RecordBatch]:
    """Rows come chunk by chunk, its own row first, then the answers by bucket."""
    table, at = encoder(path)[2:]

    def finish(own: list[bytes], answers: dict[int, bytes]) -> Iterator[pa.RecordBatch]:
        parts = [_unplanes(answers[k]) for k in sorted(answers)]
        sizes = np.concatenate([np.empty(0, np.int64), *(p[1 : 1 + p[0]] for p in parts)]).astype(np.int64)
        flat = np.concatenate([np.empty(0, np.uint32), *(p[1 + p[0] :] for p in parts)])
        starts = np.concatenate([[0], np.cumsum(sizes)])
        for raw in own:
            a, b = np.frombuffer(raw, "<u8", 2).astype(int).tolist()
            rows = pa.ipc.open_stream(zstandard.decompress(raw[16 : 16 + a])).read_all()
            number, place = _unplanes(raw[16 + a : 16 + a + b]), _unplanes(raw[16 + a + b :])
            per_text = np.concatenate([[0], np.cumsum(rows["n"].to_numpy())])
            ids, off = _gather(flat, starts, place[number] if len(number) else np.empty(0, np.int64))
            cut = off[per_text]
            out = {"doc_id": rows["doc_id"].combine_chunks(), "n_tokens": np.diff(cut)}
            texts = [ids[x:y] for x, y in zip(cut, cut[1:], strict=False)]
            out["ids_sha256"] = [hashlib.sha256(x.astype("<u4").tobytes()).hexdigest() for x in texts]
            out["decoded_sha256"] = [hashlib.sha256(_gather(table, at, x)[0].tobytes()).hexdigest() for x in texts]
            if with_ids:
                out["ids"] = pa.ListArray.from_arrays(pa.array(cut.astype(np.int32)), pa.array(ids.astype(np.int32)))
            for x in range(0, len(texts), 4096):
                yield pa.record_batch({k: v[x : x + 4096] for k, v in out.items()})

    chunk, own, answers = None, [], {}
    for batch in batches:
        for name, k, raw in zip(*(batch[c].to_pylist() for c in ("chunk", "bucket", "payload")), strict=True):
            if name != chunk:
                if own:
                    yield from finish(own, answers)
                chunk, own, answers = name, [], {}
            if k < 0:
                own.append(raw)
            else:
                answers[k] = raw
    if own:
        yield from finish(own, answers)


def encode(docs: DataFrame, input_bytes: int, path: str | None = None, with_ids: bool = True) -> DataFrame:
    """doc_id, n_tokens, digests of ids and of the decoded bytes, and the ids themselves if wanted."""
    path = path or _tokenizer_assets.path(VOCABULARY)
    docs = docs if plain_scan(docs) else materialize(docs.select("doc_id", "text"))
    buckets = max(8, -(-input_bytes // BUCKET_INPUT))
    kind = docs.schema["doc_id"].dataType.simpleString()
    schema = "chunk string, bucket int, payload binary"
    ask, own = (docs.select("doc_id", "text").mapInArrow(lambda it, x=x: _chunks(it, path, buckets, x), schema) for x in (True, False))
    n = max(int(docs.sparkSession.conf.get("spark.sql.shuffle.partitions")), 1)
    asked = ask.repartition(min(n, buckets), "bucket").sortWithinPartitions("bucket")
    answers = asked.mapInArrow(lambda it: _encode(it, path), schema)
    back = own.unionByName(answers).repartition(n, "chunk").sortWithinPartitions("chunk", "bucket")
    out = f"doc_id {kind}, n_tokens long, ids_sha256 string, decoded_sha256 string" + ", ids array<int>" * with_ids
    return back.mapInArrow(lambda it: _reassemble(it, path, with_ids), out)


def plain_scan(df: DataFrame) -> bool:
    """Whether df reads files or a checkpoint with nothing but filters and projections above, so that it comes in the
    same batches every time."""
    plan = df._jdf.queryExecution().optimizedPlan()
    while plan.children().size() == 1 and plan.nodeName() in ("Project", "Filter", "SubqueryAlias"):
        plan = plan.children().head()
    return plan.children().isEmpty() and (plan.nodeName().startswith("Relation") or plan.nodeName() in ("LogicalRelation", "LogicalRDD", "LocalRelation"))


def input_size(df: DataFrame) -> int:
    """Bytes of the files below df, as the optimiser knows them; 64 MB if it has no idea."""
    size = int(str(df._jdf.queryExecution().optimizedPlan().stats().sizeInBytes()))
    return size if size < 1 << 60 else 64 << 20


def op5_byte_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    return encode(docs, input_size(docs), with_ids=False)
