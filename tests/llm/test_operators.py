"""The corpus operators against brute force, exact round trips and SQL, and their edge cases."""

from __future__ import annotations

import base64
import hashlib
import re
import zlib
from collections import Counter

import numpy as np
import pyarrow as pa
import pytest
from conftest import DATA
from hypothesis import given, settings
from hypothesis import strategies as st
from oracle import compare, connection
from pyspark.sql import functions as F

from sortruns.llm import bpe, bwtdup, exactdup, hostgraph, langid, links, minhash, packing, pii, topk, toxicity
from sortruns.llm.queries import ORACLES, QUERIES

SMALL = DATA / "sf0.001"
WORDS = [f"w{i}" for i in range(400)]


def prose(rng, n):
    return " ".join(rng.choice(WORDS, n))


def edge_rows():
    """Nulls, empty, very long, repeated rows, ties, a null id."""
    rng = np.random.default_rng(0)
    base = prose(rng, 300)
    return [(1, None), (2, ""), (3, "   \n"), (4, base), (5, base), (5, base), (6, base.replace("w1 ", "w2 ", 1)), (7, "one"), (8, "one two"), (9, prose(rng, 30_000)), (None, base), (10, "é ß 漢字 🙂 123"), (11, "x" * 5000)]


@pytest.fixture(scope="module")
def docs(spark):
    rows = [(i, t, "en", "s", 0, "extra") for i, t in edge_rows()]
    return spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long, h string")


@pytest.fixture(scope="module")
def empty(docs):
    return docs.limit(0)


@pytest.mark.parametrize("name", sorted(ORACLES))
def test_query_matches_sql(spark, name):
    folder = DATA / ("sf0.001" if name != "op6_topk" else "sf0.01")
    compare(spark, connection(folder), folder, QUERIES[name], ORACLES[name])


# --- language ID


def test_automaton_is_built_in_place():
    """Workers hold little beside the table while it is built."""
    import tracemalloc

    symbols = np.random.default_rng(0).integers(2, 45, 20_000).tolist()
    tracemalloc.start()
    table = langid.automaton(symbols, 45)
    peak = tracemalloc.get_traced_memory()[1]
    tracemalloc.stop()
    assert peak < 2.5 * table.nbytes


def test_automaton_accepts_exactly_the_substrings():
    rng = np.random.default_rng(1)
    text = rng.integers(2, 5, 60).tolist()
    table, width = langid.automaton(text, 6), 6
    parts = {tuple(text[i:j]) for i in range(60) for j in range(i + 1, min(60, i + 8) + 1)}
    for _ in range(400):
        word = rng.integers(2, 6, rng.integers(1, 7)).tolist()
        state = breaks = 0
        for c in word:
            to = int(table[state + c])
            breaks += to >> 30
            state = to & ((1 << 30) - 1)
        assert (breaks == 0 and state != width) == (tuple(word) in parts)


def test_phrases_are_greedy_longest_matches():
    model = langid.Models({"a": "abracadabra", "b": "xyzzyx"})
    count, letters, _ = model.phrases(["abracabra", "q", ""])
    assert count[0].tolist() == [2, 9] and count[1].tolist() == [1, 1] and letters.tolist() == [9, 1, 0]


def plain_phrases(reference, text):
    """Greedy longest matches of a whole text in the reference, letter by letter."""
    at = n = 0
    while at < len(text):
        k = 1
        while at + k < len(text) and text[at : at + k + 1] in reference:
            k += 1
        at, n = at + k, n + 1
    return n


@pytest.mark.parametrize("block", [7, 512])
def test_phrases_run_on_across_blocks(monkeypatch, block):
    monkeypatch.setattr(langid, "BLOCK", block)
    rng = np.random.default_rng(8)
    make = lambda n: "".join(rng.choice(list("aaabbc "), n))
    references = {k: re.sub(" +", " ", make(400)) for k in ("p", "q")}
    texts = [re.sub(" +", " ", make(int(n))) for n in (0, 1, 6, 7, 8, 200, 3000, 511, 512, 513)] + ["a" * 2000, references["p"] * 4]
    count, _, n = langid.Models(references).phrases(texts)
    assert n.tolist() == [len(t) for t in texts]
    for i, t in enumerate(texts):
        want = [plain_phrases(references[k], t) for k in ("p", "q")]
        assert count[i].tolist() == (want if t else [0, 0])


def test_letters_of_large_alphabets_stay_apart():
    han, hangul = [[chr(a + i) for i in range(3000)] for a in (0x4E00, 0xAC00)]
    rng = np.random.default_rng(9)
    references = {"x": "".join(han[i] for i in rng.permutation(3000)), "y": "".join(hangul[i] for i in rng.permutation(3000))}
    model = langid.Models(references)
    assert model.width <= 256
    texts = [references["x"][1500:1600], references["y"][10:200], "𠀀𠀁"]
    assert model.classify(texts)[0][:2] == ["x", "y"]
    count, letters, n = model.phrases(texts)
    assert count[0, 0] == 1 and count[1, 1] == 1 and letters.tolist() == [100, 190, 2] and n[2] == 8 and (n[:2] <= [300, 570]).all()
    assert model.spelling(np.array([ord("é")], np.uint32), np.array([0, 1]))[0].tolist() == model.byte[list("é".encode())].tolist()


def test_language_query_as_a_plain_parse(spark):
    """The query's answers, from texts parsed letter by letter."""
    table = spark.read.parquet(str(SMALL / "documents.parquet"))
    references = langid.learn(table, 3000, 8)
    rows = table.select("doc_id", "text", langid.language("text", references).alias("f")).select("doc_id", "text", "f.*").collect()
    plain = lambda t: re.sub(r"[\W\d_]+", " ", (t or "").lower())
    known = {k: plain(v) for k, v in sorted(references.items())}
    for r in sorted(rows, key=lambda r: len(r["text"] or ""))[:60]:
        t = plain(r["text"])
        cost = [plain_phrases(v, t) * np.log2(len(v)) for v in known.values()]
        assert r["lang"] == (list(known)[int(np.argmin(cost))] if t.strip() else "und")


def test_learning_takes_whole_texts(spark):
    rows = [(i, "word " * (i + 1), "en") for i in range(40)] + [(100, "z" * 5000, "xx"), (101, "y" * 6000, "xx"), (102, "v" * 7000, "en")]
    table = spark.createDataFrame(rows, "doc_id long, text string, lang string")
    got = langid.learn(table, 200, 16)
    whole = {t for _, t, _ in rows}
    assert set(got["en"].split("\n")) - {""} <= whole and 200 <= len(got["en"]) < 400 and "v" not in got["en"]
    assert got["xx"].rstrip("\n") in whole and len(got["xx"]) == (5001 if not zlib.crc32(b"100") % 4 == 2 else 6001)
    again = langid.learn(table.union(table), 200, 16)
    assert set(again) == set(got)


def test_language_of_held_out_text(spark):
    out = QUERIES["op1_language_id"](spark, str(DATA / "sf0.01")).join(spark.read.parquet(str(DATA / "sf0.01" / "documents.parquet")).select("doc_id", "lang"), "doc_id")
    good = out.where("held_out").agg(F.avg((F.col("lang") == F.col("lang_pred")).cast("double"))).first()[0]
    assert good > 0.98


def test_language_edges(docs, empty):
    found = docs.select("doc_id", langid.language("text", {"en": "w1 w2 one two", "xx": "zzz"}).alias("f")).select("doc_id", "f.*")
    lang = {r["doc_id"]: (r["lang"], r["score"]) for r in found.collect()}
    assert all(lang[i] == ("und", 0.0) for i in (1, 2, 3)) and lang[7][0] == "en" and all(0 <= s <= 1 for _, s in lang.values())
    assert langid.learn(empty) == {}
    assert {r[0] for r in docs.select(langid.language("text", {})["lang"]).collect()} == {"und"}
    assert empty.select(langid.language("text", {"en": "a"})).count() == 0


# --- exact dedup


@settings(max_examples=60, deadline=None)
@given(st.lists(st.binary(max_size=3000), max_size=6))
def test_fingerprints_compose(parts):
    data = np.frombuffer(b"".join(parts), np.uint8)
    off = np.cumsum([0, *map(len, parts)])
    each, whole = exactdup.fingerprints(data, off), exactdup.fingerprints(data, np.array([0, len(data)]))
    total = np.zeros((1, 4), np.int64)
    for f, p in zip(each, parts, strict=True):
        total = exactdup.combine(total, f[None, :], np.array([len(p)]))
    assert (total == whole).all()
    for k, (p, b) in enumerate(zip(exactdup.PRIMES, exactdup.BASES, strict=True)):
        h = 0
        for x in data[:2000].tolist():
            h = (h * b + x) % p
        assert h == exactdup.fingerprints(data[:2000], np.array([0, len(data[:2000])]))[0, k]


@pytest.mark.parametrize("weak", [False, True])
def test_exact_groups(docs, empty, weak):
    args = {"primes": (3, 2, 2, 2), "bases": (1, 1, 1, 1)} if weak else {}
    got = exactdup.exact_groups(docs, **args).collect()
    texts = [(i, t or "") for i, t in edge_rows()]
    size = Counter(t for _, t in texts)
    keep = {t: max((i for i, x in texts if x == t and i is not None)) for t in size}
    want = sorted((str(i), keep[t], size[t], i == keep[t], hashlib.sha256(t.encode()).hexdigest()) for i, t in texts)
    assert sorted((str(r["doc_id"]), r["keep_id"], r["group_size"], r["kept"], r["text_sha256"]) for r in got) == want
    assert exactdup.exact_groups(empty).count() == 0


def test_false_nominees_without_an_id_or_with_the_staying_id(spark):
    """Collisions among rows that are compared with no staying row."""
    rows = [(None, "ab"), (None, "ba"), (3, "ba"), (3, "ab"), (4, "cd"), (4, "dc"), (None, "")]
    got = exactdup.exact_groups(spark.createDataFrame(rows, "doc_id long, text string"), primes=(3, 2, 2, 2), bases=(1, 1, 1, 1)).collect()
    digest = {hashlib.sha256(t.encode()).hexdigest(): t for _, t in rows}
    want = [(None, 3, 2, False, "ab"), (None, 3, 2, False, "ba"), (3, 3, 2, True, "ba"), (3, 3, 2, True, "ab"), (4, 4, 1, True, "cd"), (4, 4, 1, True, "dc"), (None, None, 1, True, "")]
    assert sorted(((r["doc_id"], r["keep_id"], r["group_size"], r["kept"], digest[r["text_sha256"]]) for r in got), key=repr) == sorted(want, key=repr)


# --- substring dedup


def covered(rows, length):
    seen = Counter()
    raw = [(i, (t or "").encode()) for i, t in rows]
    for _, b in raw:
        seen.update(b[s : s + length] for s in range(len(b) - length + 1))
    out = []
    for i, b in raw:
        mark = np.zeros(len(b) + 1, int)
        for s in range(len(b) - length + 1):
            if seen[b[s : s + length]] > 1:
                mark[s] += 1
                mark[s + length] -= 1
        on = np.cumsum(mark)[:-1] > 0
        out.append((str(i), len(b), int(on.sum()), int((on & ~np.r_[False, on[:-1]]).sum()) if len(b) else 0, hashlib.sha256(bytes(np.frombuffer(b, np.uint8)[~on])).hexdigest()))
    return sorted(out)


def passages(rows, length=50):
    """Maximal passages of `length` words and more in strings that another document holds too, by row."""
    words = [(i, [w for w in re.split(r"[ \t-\r]+", t or "") if w]) for i, t in rows]
    holders = {}
    for i, w in words:
        for s in range(len(w) - length + 1):
            holders.setdefault(tuple(w[s : s + length]), set()).add(i)
    out = []
    for i, w in words:
        starts = [s for s in range(len(w) - length + 1) if len(holders[tuple(w[s : s + length])]) > 1]
        out.append((str(i), sum(1 for a, b in zip([None, *starts], starts, strict=False) if a is None or b > a + length)))
    return sorted(out)


@pytest.mark.parametrize("contexts", [8192, 1])
def test_substring_dedup(spark, docs, empty, contexts):
    rng = np.random.default_rng(4)
    passage, passage2 = prose(rng, 150), prose(rng, 130)
    rows = edge_rows()
    rows += [(20 + k, f"{prose(rng, 40)} {passage[k * 7 :]} {prose(rng, 60)}") for k in range(12)]
    rows += [(40 + k, f"{prose(rng, 20)}é{passage2}{'' if k % 2 else passage2} {prose(rng, 5)}") for k in range(5)]
    short = " ".join(f"{w}" for w in rng.integers(0, 1000, 70))  # over 50 words, under 400 bytes
    rows += [(80 + k, f"{prose(rng, 20)} {short[4 * k :]} {prose(rng, 9)} {short if k == 2 else ''}") for k in range(4)]
    rows += [(90, f"{short[::-1]} {short[::-1]}")]  # repeats inside one document only
    rows += [(60, "ab" * 700), (61, "ab" * 450 + "c"), (62, "y" * 399), (63, "y" * 399), (64, "z" * 401)]
    df = spark.createDataFrame(rows, "doc_id long, text string")
    found = bwtdup.substring_dedup(df, contexts).collect()
    got = sorted((str(r["doc_id"]), r["n_bytes"], r["n_removed"], r["n_spans"], r["kept_sha256"]) for r in found)
    assert got == covered(rows, 400)
    assert sorted((str(r["doc_id"]), r["n_passages"]) for r in found) == passages(rows)
    assert bwtdup.substring_dedup(empty).count() == 0


def test_substring_dedup_on_the_given_documents(spark):
    rows = [(r["doc_id"], r["text"]) for r in spark.read.parquet(str(SMALL / "documents.parquet")).collect()]
    got = sorted((str(r["doc_id"]), r["n_bytes"], r["n_removed"], r["n_spans"], r["kept_sha256"]) for r in QUERIES["op3_substring_dedup"](spark, str(SMALL)).collect())
    assert got == covered(rows, 400)


@settings(max_examples=60, deadline=None)
@given(st.lists(st.lists(st.integers(1, 3), min_size=1, max_size=12), min_size=1, max_size=9), st.integers(1, 4))
def test_merged_transforms_sort_all_suffixes(strings, shard):
    """The interleave of shard transforms orders suffixes as one sort does, and common prefixes agree."""
    depth = 8
    flat, begin = [], []
    for s in strings:
        begin.append(len(flat))
        flat += [*s, 0]
    text, begin = np.array(flat), [*begin, len(flat)]
    shards = [bwtdup.transform(text[begin[i] : begin[min(i + shard, len(strings))]], begin[i], depth) for i in range(0, len(strings), shard)]
    whole, prefix = bwtdup.merged(shards, depth)

    def suffix(p):
        k = next(i for i in range(len(strings)) if p < begin[i + 1])
        return [(1, x) for x in flat[p : begin[k + 1] - 1]] + [(0, k)]

    assert sorted(whole.places.tolist()) == list(range(len(flat)))
    cut = [suffix(p)[:depth] for p in whole.places.tolist()]
    assert all(a <= b for a, b in zip(cut, cut[1:], strict=False))
    for a, b, n in zip(cut, cut[1:], prefix.tolist()[1:], strict=False):
        same = next((i for i, (x, y) in enumerate(zip(a, b, strict=False)) if x != y), depth)
        assert min(same, depth) == min(n, depth)


# --- toxicity


def test_nnpu_finds_the_words_that_mark_positives():
    rng = np.random.default_rng(2)
    doc = lambda bad: np.unique(np.r_[rng.integers(10, 400, 60), 1 if bad else 9, 2 if bad and rng.random() < 0.5 else 9]).astype(np.uint64)
    positive = [doc(True) for _ in range(200)]
    unlabelled = [doc(rng.random() < 0.2) for _ in range(1000)]
    model = toxicity.fit(positive, unlabelled, 0.2)
    weight = dict(zip(model["words"].tolist(), model["weights"].tolist(), strict=True))
    assert 1 in weight and model["bias"] < -0.8 and model["bias"] + weight[1] > 0


def plain_nnpu(positive, unlabelled, prior, chosen, rounds, rate, decay):
    """The same risk and steps over dense arrays, one document at a time."""
    x = lambda docs: np.array([[float(w in d) for w in chosen] + [1.0] for d in docs])
    xp, xu = x(positive), x(unlabelled)
    w, m, v = np.zeros(len(chosen) + 1), 0.0, 0.0
    w[-1] = np.log(prior / (1 - prior))
    slope = lambda z: 1 / (1 + np.exp(-z))
    for t in range(1, rounds + 1):
        negative = np.mean([np.log1p(np.exp(z)) for z in xu @ w]) - prior * np.mean([np.log1p(np.exp(z)) for z in xp @ w])
        as_positive = sum(prior * (slope(z) - 1) / len(xp) * a for z, a in zip(xp @ w, xp, strict=True))
        as_negative = sum(slope(z) / len(xu) * a for z, a in zip(xu @ w, xu, strict=True)) - sum(prior * slope(z) / len(xp) * a for z, a in zip(xp @ w, xp, strict=True))
        g = as_positive + as_negative if negative >= 0 else -as_negative
        g = g + decay * np.r_[w[:-1], 0]
        m, v = 0.9 * m + 0.1 * g, 0.999 * v + 0.001 * g * g
        w = w - rate * (m / (1 - 0.9**t)) / (np.sqrt(v / (1 - 0.999**t)) + 1e-8)
    return w


def test_nnpu_takes_the_steps_of_the_plain_risk():
    rng = np.random.default_rng(7)
    doc = lambda bad: np.unique(np.r_[rng.integers(10, 60, 12), [1] if bad else [9], [2] if bad and rng.random() < 0.6 else [9]]).astype(np.uint64)
    positive, unlabelled = [doc(True) for _ in range(40)], [doc(rng.random() < 0.3) for _ in range(120)]
    model = toxicity.fit(positive, unlabelled, 0.3, rounds=60)
    want = plain_nnpu([set(d.tolist()) for d in positive], [set(d.tolist()) for d in unlabelled], 0.3, model["words"].tolist(), 60, 0.05, 1e-4)
    assert np.allclose([*model["weights"], model["bias"]], want, atol=2e-3)


def test_toxicity_where_rows_and_labels_repeat(spark):
    rows = [(i, f"plain text number {i} {'vile' if i % 3 == 0 else 'kind'}") for i in range(200)]
    labels = [(i, int(i % 3 == 0)) for i in range(200)] + [(0, 0), (None, 1), (5, None)]
    schema = "doc_id long, text string", "doc_id long, toxic int"
    model = toxicity.learn(spark.createDataFrame(rows + rows, schema[0]), spark.createDataFrame(labels + labels, schema[1]))
    got = spark.createDataFrame([*rows, *rows, (None, None)], schema[0]).select("text", toxicity.toxicity("text", model).alias("s")).collect()
    assert all((r["s"] > 0.5) == ("vile" in (r["text"] or "")) for r in got)


def test_toxicity_of_held_out_documents(spark):
    d = str(DATA / "sf0.1")
    out = QUERIES["op4_toxicity"](spark, d).join(spark.read.parquet(f"{d}/labels.parquet"), "doc_id").where("held_out")
    r = out.agg(F.avg((F.col("predicted") == F.col("toxic")).cast("double")).alias("good"), F.count_if(F.expr("predicted = 1 AND toxic = 0")).alias("wrong"), F.count_if(F.expr("predicted = 1 AND toxic = 1")).alias("right")).first()
    assert r["good"] > 0.95 and r["right"] > 10 * r["wrong"]


def test_toxicity_edges(docs, empty, spark):
    none = toxicity.learn(docs, spark.createDataFrame([], "doc_id long, toxic int"))
    assert all(r[0] < 1e-9 for r in docs.select(toxicity.toxicity("text", none)).collect())
    assert empty.select(toxicity.toxicity("text", none)).count() == 0


# --- byte-level BPE


def test_bpe_as_the_library(spark, docs, empty):
    from sortruns import _tokenizer_assets
    import tiktoken

    path = _tokenizer_assets.path(bpe.VOCABULARY)
    with open(path, "rb") as f:
        ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, f)}
    library = tiktoken.Encoding("own", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=ranks, special_tokens={})
    odd = ["a  b\t\n\n c \x1c\x85  x", "don't  we'll 'S <|endoftext|>", "  ", "  a", "1234 ½ Ⅷ ٣", "é ​﻿🙂👍🏽", "tail  "]
    rows = [(r["doc_id"], r["text"]) for r in docs.select("doc_id", "text").collect()] + [(100 + i, t) for i, t in enumerate(odd)]
    df = spark.createDataFrame(rows, "doc_id long, text string")
    got = sorted((str(r["doc_id"]), r["n_tokens"], r["ids_sha256"], r["decoded_sha256"], tuple(r["ids"])) for r in bpe.encode(df, 1 << 20).collect())
    want = []
    for i, t in rows:
        ids = library.encode_ordinary(t or "")
        want.append((str(i), len(ids), hashlib.sha256(np.array(ids, "<u4").tobytes()).hexdigest(), hashlib.sha256((t or "").encode()).hexdigest(), tuple(ids)))
    assert got == sorted(want)
    assert bpe.encode(empty, 1).count() == 0


# --- exact top-k


def test_top_k_edges(spark):
    nan, inf = float("nan"), float("inf")
    rows = [(0, [1.0, 2.0]), (1, [1.0, 2.0]), (2, [2.0]), (3, [nan, 1.0]), (4, [inf, 1.0]), (5, None), (6, [None, 1.0]), (7, []), (8, [1e6, -1e6, 5e5]), (9, [1e30, 0.0]), (1, [1.0, 2.0]), (10, [-3.0, 0.001])]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<float>")
    got = topk.top_k(df.where("vec_id IN (0, 7, 8)"), df, 3).orderBy("query_id", "rank").collect()
    scaled = {i: [int(np.floor(256 * float(np.float32(x)))) for x in v] for i, v in rows if v is not None and all(x is not None and np.isfinite(x) for x in v)}
    for q in (0, 7, 8):
        all_ = [(-max(-(2**63), min(2**63 - 1, sum(a * b for a, b in zip(scaled[q], scaled[i], strict=False)))), i) for i, v in rows if i in scaled and i != q]
        assert [(-r["score"], r["vec_id"]) for r in got if r["query_id"] == q] == sorted(all_)[:3]
    assert topk.top_k(df.limit(0), df).count() == 0 and topk.top_k(df, df.limit(0)).count() == 0


def test_top_k_where_ids_repeat(spark):
    """The least vector of an id is its query; each of its rows is a candidate; rows without an id take no part."""
    rows = [(0, [1.0, 0.0]), (0, [0.0, 1.0]), (1, [1.0, 0.0]), (2, [0.0, 3.0]), (2, [0.0, 2.0]), (None, [9.0, 9.0])]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<float>")
    got = topk.top_k(df.where("vec_id = 0 OR vec_id IS NULL"), df, 2).collect()
    assert [tuple(r) for r in sorted(got)] == [(0, 1, 2, 3 << 16), (0, 2, 2, 2 << 16)]


def test_top_k_over_many_tiles(spark, monkeypatch):
    rng = np.random.default_rng(3)
    rows = [(i, [float(x) for x in rng.normal(size=8)]) for i in range(900)]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<double>")
    m = np.floor(256 * np.array([v for _, v in rows]))
    for tile, block in ((32, 100), (1024, 16384)):
        monkeypatch.setattr(topk, "TILE", tile)
        monkeypatch.setattr(topk, "QUERIES", block)
        got = {(r["query_id"], r["rank"]): (r["vec_id"], r["score"]) for r in topk.top_k(df.where("vec_id % 2 = 0"), df, 3).collect()}
        for q in range(0, 900, 2):
            want = sorted((-int(x), i) for i, x in enumerate(m @ m[q]) if i != q)[:3]
            assert [got[q, k + 1] for k in range(3)] == [(i, -x) for x, i in want]


def test_top_k_rows_stay_small(spark, monkeypatch):
    """No row that travels holds more than a tile of queries or a block of candidates, in 16 bits where they fit."""
    seen = []
    made = topk._block
    monkeypatch.setattr(topk, "_block", lambda *a: seen.append(b := made(*a)) or b)
    n = 3000
    v = pa.array([[0.5, -0.25, i / n] for i in range(n)], pa.list_(pa.float64()))
    rows = lambda g: iter([pa.RecordBatch.from_pydict({"vec_id": pa.array(range(n)), "v": v, "g": pa.array([g] * n, pa.int32())})])
    for g in (0, -1):
        out = list(topk._pack(rows(g)))
        sizes = [len(b["ids"][0].as_py()) // 8 for b in out]
        assert sum(sizes) == n and max(sizes) <= (topk.TILE if g == 0 else topk.CANDIDATES)
        assert all(len(b["vectors"][0].as_py()) == 2 * 3 * k for b, k in zip(out, sizes, strict=True))


def test_top_k_of_equal_and_of_large_vectors(spark):
    """Ties at the k-th place go to the smaller id; whole numbers beyond single precision stay exact."""
    rows = [(i, [1.0, 1.0] if i < 60 else [4e5, float(i)]) for i in range(70)]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<double>")
    got = {(r["query_id"], r["rank"]): (r["vec_id"], r["score"]) for r in topk.top_k(df.where("vec_id % 3 = 0 AND vec_id < 60 OR vec_id = 66"), df, 5).collect()}
    scaled = {i: [int(256 * x) for x in v] for i, v in rows}
    for q in [*range(0, 60, 3), 66]:
        want = sorted((-sum(a * b for a, b in zip(scaled[q], scaled[i], strict=True)), i) for i in scaled if i != q)[:5]
        assert [got[q, k + 1] for k in range(5)] == [(i, -x) for x, i in want]


def test_segment_bounds_hold():
    rng = np.random.default_rng(0)
    a, b = np.floor(256 * rng.normal(size=(50, 37))), np.floor(256 * rng.normal(size=(60, 37)))
    last = np.inf
    for s in topk.LEVELS:
        (ma, da), (mb, db) = topk.segments(a, s), topk.segments(b, s)
        bound = ma @ mb.T + da @ db.T
        assert (bound >= a @ b.T - 1e-6).all() and bound.mean() <= last
        last = bound.mean()


# --- near-duplicates


def brute_groups(rows, size, percent):
    def words(t):
        return re.findall(r"[^\x20\x09-\x0D]+", re.sub("[A-Z]", lambda m: m[0].lower(), t or ""))

    sets = []
    for i, t in rows:
        w = words(t)
        sets.append((i, {tuple(w[k : k + size]) for k in range(len(w) - size + 1)} if len(w) >= size else {tuple(w)} if w else set()))
    best = {i: i for i, _ in sets}

    def find(x):
        while best[x] != x:
            x = best[x]
        return x

    for k, (i, a) in enumerate(sets):
        for j, b in sets[:k]:
            both = len(a & b)
            if i is not None and j is not None and a and b and 100 * both >= percent * (len(a) + len(b) - both):
                x, y = find(i), find(j)
                best[max(x, y)] = min(x, y)
    return sorted((str(i), len(s), find(i)) for i, s in sets)


def near_rows(seed=3):
    rng = np.random.default_rng(seed)
    rows = edge_rows()
    for g in range(4):
        base = rng.choice(WORDS, 120)
        for k in range(40):
            t = base.copy()
            t[rng.integers(0, 120, k % 9)] = rng.choice(WORDS, k % 9)
            rows.append((100 + 50 * g + k, " ".join(t)))
    return rows + [(900, "A b C"), (901, "a B c"), (902, "a b"), (903, "A B")]


@pytest.mark.parametrize(("size", "percent"), [(3, 85), (5, 80)])
def test_near_groups(spark, empty, size, percent):
    rows = near_rows()
    df = spark.createDataFrame(rows, "doc_id long, text string")
    got = minhash.near_groups(df, size, percent).collect()
    assert sorted((str(r["doc_id"]), r["n_shingles"], r["component_id"]) for r in got) == brute_groups(rows, size, percent)
    assert all(r["kept"] == (r["doc_id"] == r["component_id"]) for r in got)
    assert minhash.near_groups(empty, size, percent).count() == 0


def test_near_groups_where_ids_repeat(spark):
    """Rows of one id belong together, whichever of their texts is linked."""
    rng = np.random.default_rng(11)
    a, b, c = (prose(rng, 60) for _ in range(3))
    rows = [(1, a), (1, b), (2, a + " x"), (3, b + " y"), (4, c), (5, c), (5, c)]
    for order in (rows, rows[::-1]):
        got = minhash.near_groups(spark.createDataFrame(order, "doc_id long, text string"), 3, 80).collect()
        assert {(r["doc_id"], r["component_id"]) for r in got} == {(1, 1), (2, 1), (3, 1), (4, 4), (5, 4)} and len(got) == len(rows)


def test_large_components_have_blocks_of_their_own(spark, monkeypatch):
    monkeypatch.setattr(minhash, "BLOCK", 4)
    rows = near_rows(13)
    got = minhash.near_groups(spark.createDataFrame(rows, "doc_id long, text string"), 5, 80).collect()
    assert sorted((str(r["doc_id"]), r["n_shingles"], r["component_id"]) for r in got) == brute_groups(rows, 5, 80)


def test_settled_blocks_join_what_brute_force_joins():
    rng = np.random.default_rng(5)
    base = rng.integers(0, 10**6, 100).astype(np.int64)
    sets = [np.unique(np.r_[base[rng.random(100) > 0.06], rng.integers(0, 10**6, 4)]) for _ in range(60)]
    doc, side = np.arange(60), np.repeat([0, 1], 30)
    left, right = minhash.settled(doc, doc.copy(), side, sets, 80)
    for a, b in zip(left, right, strict=True):
        assert 100 * len(np.intersect1d(sets[a], sets[b])) >= 80 * len(np.union1d(sets[a], sets[b]))
    parent = list(range(60))
    find = lambda x: x if parent[x] == x else find(parent[x])
    for a in range(30):
        for b in range(30, 60):
            if 100 * len(np.intersect1d(sets[a], sets[b])) >= 80 * len(np.union1d(sets[a], sets[b])):
                parent[find(b)] = find(a)
    mine = list(range(60))
    seek = lambda x: x if mine[x] == x else seek(mine[x])
    for a, b in zip(left, right, strict=True):
        mine[seek(b)] = seek(a)
    assert len({find(i) for i in range(60)}) == len({seek(i) for i in range(60)})


def test_components_of_a_chain_and_a_star(spark):
    pairs = [(i, i + 1) for i in range(60)] + [(100, 100 + i) for i in range(1, 40)] + [(200, 200)]
    got = {r["node"]: r["component"] for r in links.components(spark.createDataFrame(pairs, "a long, b long")).collect()}
    assert got == {i: 0 for i in range(61)} | {100 + i: 100 for i in range(40)}


# --- URL filter


def test_host_graph(spark):
    link = lambda *hosts: "".join(f'<a href="https://{h}/x">x</a>' for h in hosts)
    pages = [(1, "https://bad.net/", link("mirror.com")), (2, "http://MIRROR.com/a?b", link("bad.net")), (3, "https://good.org/fr/1", link("friend.com")), (4, "https://friend.com", None), (5, None, None), (6, "no scheme", ""), (7, "https://x.example.net/en/1#t", ""), (8, "https://x.example.net/fr/1", ""), (9, "https://netx/", ""), (10, "https://a.net", ""), (11, "https://bad.net/2", ""), (12, "https://bad.net/3", link("mirror.com"))]
    df = spark.createDataFrame(pages, "page_id long, url string, html string").withColumn("host", F.lit("clash"))
    got = {r["page_id"]: (r["host"], r["path"], r["rule"], r["verdict"]) for r in hostgraph.judge(df).collect()}
    assert got[1] == ("bad.net", "/", "net/", "block") and got[2] == ("mirror.com", "/a", None, "block")
    assert got[3][2:] == ("org/fr/", "allow") and got[4] == ("friend.com", "", None, "allow")
    assert got[5] == ("", "", None, "allow") == got[6]
    assert got[7][2:] == ("example.net/en/", "allow") and got[8][2:] == ("net/", "block") and got[9][2] is None and got[10][2] is None
    assert hostgraph.judge(df.limit(0)).count() == 0


def test_long_urls_and_pages_without_an_id(spark):
    long = "https://a.org/fr/" + "x" * 200_000
    rows = [(None, long, ""), (None, None, None), (1, long + "?q", "<a href=" * 5000), (1, "https://b.net/", None)]
    got = sorted((r["page_id"] or 0, r["host"], len(r["path"]), r["verdict"]) for r in hostgraph.judge(spark.createDataFrame(rows, "page_id long, url string, html string")).collect())
    assert got == [(0, "", 0, "allow"), (0, "a.org", 200_004, "allow"), (1, "a.org", 200_004, "allow"), (1, "b.net", 1, "block")]


def test_propagation_is_personalised_pagerank(spark):
    rng = np.random.default_rng(1)
    n = 12
    edges = {(int(a), int(b)): int(w) for a, b, w in zip(rng.integers(0, n, 30), rng.integers(0, n, 30), rng.integers(1, 4, 30), strict=True) if a != b}
    seeds = [(f"h{i}", int(i % 5 == 0), int(i % 4 == 1), 3) for i in range(n)]
    hosts = spark.createDataFrame(seeds, "host string, allowed long, blocked long, pages long")
    rows = spark.createDataFrame([(f"h{a}", f"h{b}", w) for (a, b), w in edges.items()], "src string, dst string, weight long")
    got = {r["host"]: (r["trust"], r["distrust"], r["mass"]) for r in hostgraph.propagate(hosts, rows, rounds=8).collect()}

    def rank(seed, forth):
        m = np.zeros((n, n))
        for (a, b), w in edges.items():
            m[(b, a) if forth else (a, b)] += w
        out = m.sum(0)
        m[:, out > 0] /= out[out > 0]
        m[out == 0, out == 0] = 1
        x = np.array(seed, float)
        for _ in range(8):
            x = 0.15 * np.array(seed) + 0.85 * m @ x
        return x

    want = zip(rank([s[1] for s in seeds], True), rank([s[2] for s in seeds], False), rank([s[3] for s in seeds], True), strict=True)
    for i, w in enumerate(want):
        assert got[f"h{i}"] == pytest.approx(w, abs=1e-9)


def test_ranks_converge(spark):
    """Ranks of a ring of hosts with a short cut, against the solution of their equations."""
    n, damping = 22, 0.6
    links = [(f"h{i:02}", f"h{(i + 1) % n:02}", 1) for i in range(n)] + [("h00", "h05", 3)]
    hosts = spark.createDataFrame([(f"h{i:02}", int(i == 0), int(i == n - 1), 1) for i in range(n)], "host string, allowed long, blocked long, pages long")
    got = hostgraph.propagate(hosts, spark.createDataFrame(links, "src string, dst string, weight long"), damping).orderBy("host").toPandas()
    w = np.zeros((n, n))
    for a, b, k in links:
        w[int(a[1:]), int(b[1:])] += k
    forth, back = w / w.sum(1, keepdims=True), w.T / w.T.sum(1, keepdims=True)
    solve = lambda share, seed: np.linalg.solve(np.eye(n) - damping * share.T, (1 - damping) * seed)
    assert np.allclose(got.trust, solve(forth, np.eye(n)[0]), rtol=0, atol=5e-6)
    assert np.allclose(got.distrust, solve(back, np.eye(n)[n - 1]), rtol=0, atol=5e-6)
    assert np.allclose(got.mass, solve(forth, np.ones(n)), rtol=0, atol=5e-6)


# --- PII


PRIVATE = ["user34@mail7.example.com", "+1 (017) 555-7713", "152.143.123.131", "4111111111111111", "4689387053447877", "4111 1111 1111 1111", "1999-02-28", "28.02.1999", "02/28/1999", "24be64439e3e49cf46b2d7c90f3602a3d0b907ff", "DE89370400440532013000", "123-45-6789"]
PLAIN = ["300.1.1.1", "1999-02-30", "666-12-1234", "1.2.3.4.5", "DE89370400440532013001", "12345", "a@b", "no data", ""]


def luhn(d):
    return sum(sum(divmod(2 * int(c), 10)) if i % 2 else int(c) for i, c in enumerate(reversed(d))) % 10 == 0


def test_pseudonyms(spark, empty):
    rows = [(i, f"$$$ {t}### {t}.") for i, t in enumerate(PRIVATE)] + [(300, "end.4111111111111111 and.152.143.123.131 x")] + [(100 + i, f"x {t} y") for i, t in enumerate(PLAIN)] + [(200, None)]
    out = pii.anonymise(spark.createDataFrame(rows, "doc_id long, text string"), key="k")
    new = {r["doc_id"]: r["text"] for r in out.collect()}
    form = lambda t: re.sub("[a-z]", "a", re.sub("[A-Z]", "A", re.sub(r"\d", "0", t)))
    for i, t in enumerate(PRIVATE):
        first, second = re.fullmatch(r"\$\$\$ (.*)### (.*)\.", new[i]).groups()
        assert first == second != t and t not in new[i]
        if "@" not in t and "." not in t and len(t) != 40:
            assert form(first) == form(t)
        if re.fullmatch(r"[\d ]{16,19}", t):
            assert luhn(first.replace(" ", "")) == luhn(t.replace(" ", ""))
    assert "4111111111111111" not in new[300] and "152.143.123.131" not in new[300]
    assert new[0].count("@mail7.example.com") == 2
    assert new[3].split()[1].rstrip("#") == new[5][4 : new[5].index("#")].replace(" ", "")  # equal numbers in other spelling
    year, month, day = new[6][4 : new[6].index("#")].split("-")
    assert f"{day}.{month}.{year}" in new[7] and f"{month}/{day}/{year}" in new[8]
    assert all(new[100 + i] == f"x {t} y" for i, t in enumerate(PLAIN)) and new[200] is None
    assert pii.anonymise(empty, key="k").count() == 0


def test_email_keeps_its_form(spark):
    texts = ["Bob.Smith7+x@mail.org", "bob.smith7+x@mail.org", "BOB.SMITH7+X@mail.org", "user12@a.de", "user13@a.de", "usex12@a.de", "12@a.de"]
    out = pii.anonymise(spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string"), key="k")
    new = [r["text"] for r in out.orderBy("doc_id").collect()]
    form = lambda t: re.sub("[a-z]", "a", re.sub("[A-Z]", "A", re.sub(r"\d", "0", t)))
    assert all(form(a.split("@")[0]) == form(b.split("@")[0]) and a != b for a, b in zip(texts, new, strict=True))
    assert new[0].lower() == new[1] == new[2].lower() and len(set(new)) == len(texts)
    other = pii.anonymise(spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string"), key="another").orderBy("doc_id").collect()
    assert all(r["text"] != t for r, t in zip(other, new, strict=True))


def test_pii_of_long_texts_repeated_rows_and_clashing_columns(spark):
    long = "plain words " * 30_000 + "4111111111111111 " + "more words " * 30_000
    rows = [(1, long, 1, 2), (1, long, 1, 2), (None, "300.1.1.1 and 152.143.123.131", 3, 4)]
    out = pii.anonymise(spark.createDataFrame(rows, "doc_id long, text string, __matches long, __new long"), key="k")
    got = out.collect()
    assert out.columns == ["doc_id", "text", "__matches", "__new", "n_found"] and [r["n_found"] for r in got] == [1, 1, 1]
    assert got[0]["text"] == got[1]["text"] and len(got[0]["text"]) == len(long) and "4111111111111111" not in got[0]["text"]
    assert got[2]["text"].startswith("300.1.1.1 and ") and got[2]["__matches"] == 3


def test_pii_query_changes_matches_only(spark):
    """The query's answers, against the matches of a plain regular expression."""
    table = {r["doc_id"]: r["text"] for r in spark.read.parquet(str(SMALL / "documents.parquet")).collect()}
    found = 0
    for r in QUERIES["op9_pii"](spark, str(SMALL)).collect():
        old, new = table[r["doc_id"]], r["text"]
        spots = [m.span() for m in re.finditer(pii.PATTERN, old or "", re.ASCII)]
        ends = [0, *(x for s in spots for x in s), len(old or "")]
        rest = [re.escape((old or "")[a:b]) for a, b in zip(ends[::2], ends[1::2], strict=True)]
        m = re.fullmatch("(.+?)".join(rest), new or "", re.S)
        assert m and r["n_found"] == sum(a != old[x:y] for a, (x, y) in zip(m.groups(), spots, strict=True))
        found += r["n_found"]
    assert found > 20


def test_other_written_forms(spark):
    forms = ["2024/01/02", "2024-1-2", "1/2/2024", "3.4.2021", "12 March 2021", "Mar 12, 2021", "(212) 555-1234", "555-123-4567", "+33 1 23 45 67 89", "01 23 45 67 89", "3782 822463 10005", "DE89 3704 0044 0532 0130 00", "NO93 8601 1117 947"]
    pairs = [("DE89 3704 0044 0532 0130 00", "DE89370400440532013000"), ("3782 822463 10005", "378282246310005"), ("(212) 555-1234", "212-555-1234"), ("2024/01/02", "2024-01-02")]
    plain = ["2024/13/02", "31 February 2021", "30.2.2021", "DE89 3704 0044 0532 0130 01", "1.2.3", "12 Marching 2021"]
    texts = [*(f"a {t}, {t} b" for t in forms), *(f"{a} | {b}" for a, b in pairs), *(f"x {t} y" for t in plain), "at 2024-01-02T10:00:00Z", "2024-01-02", "BE68 5390 0754 7034 USA"]
    out = pii.anonymise(spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string"), key="k")
    new = [r["text"] for r in out.orderBy("doc_id").collect()]
    for t, got in zip(forms, new, strict=False):
        first, second = re.fullmatch(r"a (.*), (\1) b", got).groups()
        assert t not in got and first == second, t
    bare = lambda t: re.sub("[^0-9A-Z]", "", t)
    linked = new[len(forms) :]
    for (a, b), got in zip(pairs, linked, strict=False):
        x, y = got.split(" | ")
        assert bare(x) == bare(y) and x != a and y != b
        assert re.sub("[0-9]", "0", x) == re.sub("[0-9]", "0", a)
    x = bare(linked[0].split(" | ")[0])
    assert int("".join(str(int(c, 36)) for c in x[4:] + x[:4])) % 97 == 1
    assert luhn(bare(linked[1].split(" | ")[0]))
    assert linked[len(pairs) : len(pairs) + len(plain)] == [f"x {t} y" for t in plain]
    assert new[-3] == f"at {new[-2]}T10:00:00Z" and new[-2] != "2024-01-02"
    assert new[-1].endswith(" USA") and not new[-1].startswith("BE68 5390 0754 7034")


@pytest.mark.parametrize(("a", "b"), [(1, 10), (10, 10), (27, 31), (16, 16)])
def test_permute_is_a_bijection(spark, a, b):
    v = spark.range(a * b).select(pii.permute(F.col("id"), F.lit(a).cast("long"), F.lit(b).cast("long"), F.lit("t"), "k").alias("v"))
    assert sorted(r["v"] for r in v.collect()) == list(range(a * b))


def test_pii_plan_runs_no_python(docs):
    plan = pii.anonymise(docs.select("doc_id", "text"), key="k")._jdf.queryExecution().executedPlan().toString()
    assert not re.search("Python|Arrow|Pandas", plan)


# --- packing


@settings(max_examples=80, deadline=None)
@given(st.dictionaries(st.integers(1, 32), st.integers(1, 40), max_size=12))
def test_plans_use_every_token_once(histogram):
    done = Counter()
    for p in packing.plan(histogram, 32):
        assert p.total == sum(k for *_, k in p.parts) <= 32
        assert not packing.padded(p, 32)
        for size, rank, start, k in p.parts:
            for r in range(rank, rank + p.count):
                done.update((size, r, s) for s in range(start, start + k))
    assert done == Counter((size, r, s) for size, n in histogram.items() for r in range(n) for s in range(size))


def test_packing(spark, docs, empty):
    from sortruns import _tokenizer_assets
    from tokenizers import Tokenizer

    tokens = Tokenizer.from_file(_tokenizer_assets.path("byte_bpe_50k.json"))
    rng = np.random.default_rng(6)
    rows = [(r["doc_id"], r["text"]) for r in docs.select("doc_id", "text").collect()] + [(100 + i, prose(rng, int(n))) for i, n in enumerate(rng.integers(1, 900, 60))] + [(300, "x <|endoftext|> y")]
    got = packing.pack(spark.createDataFrame(rows, "doc_id long, text string")).toPandas()
    ids = {}
    for i, t in rows:
        ids.setdefault(str(i), np.array([*tokens.encode(t or "", add_special_tokens=False).ids, 0], "<u4"))
    times = Counter(str(i) for i, _ in rows)
    got["doc_id"] = ["None" if x != x else str(int(x)) for x in got["doc_id"]]
    for r in got.itertuples():
        whole = ids[r.doc_id]
        assert r.doc_tokens == len(whole) and r.ids_crc32 == zlib.crc32(whole[r.start : r.start + r.length].tobytes())
    for d, part in got.groupby("doc_id"):
        used = np.zeros(len(ids[d]), int)
        for s, n in zip(part.start, part.length, strict=True):
            used[s : s + n] += 1
        assert (used == times[d]).all()
    for _, part in got.sort_values("offset").groupby("sequence_id"):
        assert part.offset.tolist() == np.r_[0, np.cumsum(part.length)[:-1]].tolist() and part.length.sum() <= 1024
    assert packing.pack(empty).count() == 0


def test_packing_matches_added_tokens(spark):
    """The ids of the tokenizer file as it is: an added token is one id wherever a text holds it."""
    from sortruns import _tokenizer_assets
    from tokenizers import Tokenizer

    tokens = Tokenizer.from_file(_tokenizer_assets.path("byte_bpe_50k.json"))
    end = "<|endoftext|>"
    texts = [f"hello {end} world", end, f"{end}{end}", f"a  {end}  b\n{end}", f"<|endoftext{end}|>", "<|endoftext|", f"é {end}漢", f"{'word ' * 1500}{end}{' word' * 700}"]
    rows = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    got = packing.pack(rows).toPandas()
    assert set(got.doc_id) == set(range(len(texts)))
    ids = [np.array([*tokens.encode(t, add_special_tokens=False).ids, 0], "<u4") for t in texts]
    assert 50256 in ids[0]
    for r in got.itertuples():
        assert r.doc_tokens == len(ids[r.doc_id]) and r.ids_crc32 == zlib.crc32(ids[r.doc_id][r.start : r.start + r.length].tobytes())
