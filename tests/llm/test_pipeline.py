"""The corpus pipeline, stage by stage, against brute force on the smallest documents."""

from __future__ import annotations

import re
from collections import defaultdict
from pathlib import Path

import pytest
from conftest import DATA

import corpus_pipeline as cp

D = str(DATA / "sf0.001")


def near_kept(rows):
    from test_operators import brute_groups

    return {int(i) for i, _, c in brute_groups(rows, 5, 80) if int(i) == c}


def test_stages(spark, tmp_path):
    docs = spark.read.parquet(f"{D}/documents.parquet")
    columns = docs.columns
    seen = {}
    for name, stage in cp.STAGES:
        stage(spark, docs, D).write.parquet(str(tmp_path / name))
        before, docs = docs, spark.read.parquet(str(tmp_path / name))
        seen[name] = (before, docs)
        if name != cp.STAGES[-1][0]:
            assert docs.columns == columns
    rows = lambda df: {r["doc_id"]: r["text"] for r in df.collect()}
    before, after = map(rows, seen["language_id"])
    assert set(after) == {i for i, t in before.items() if t and any(c.isalpha() for c in t)}
    before, after = map(rows, seen["exact_dedup"])
    last = defaultdict(int)
    for i, t in before.items():
        last[t] = max(last[t], i)
    assert set(after) == set(last.values())
    before, after = map(rows, seen["minhash_dedup"])
    assert set(after) == near_kept(sorted(before.items()))
    before, after = map(rows, seen["pii"])
    assert set(before) == set(after)
    assert all(r["n_chars"] == len(r["text"]) for r in seen["pii"][1].collect())
    before, packed = seen["packing"]
    assert {r["doc_id"] for r in packed.collect()} == set(rows(before))


def test_run(spark):
    out = cp.run(spark, D)
    assert out.count() > 100 and "sequence_id" in out.columns


@pytest.mark.parametrize("name", [n for n, _ in cp.STAGES])
def test_stage_on_no_rows_and_odd_rows(spark, name):
    docs = spark.read.parquet(f"{D}/documents.parquet")
    stage = dict(cp.STAGES)[name]
    assert stage(spark, docs.limit(0), D).count() == 0
    odd = spark.createDataFrame([(1, None, None, None, None), (2, "", "en", "s", 0), (3, "word", None, "s", 4), (3, "word", None, "s", 4), (None, "word two", "en", "s", 8)], docs.schema)
    kept = stage(spark, odd, D)
    if name in ("exact_dedup", "minhash_dedup"):
        assert kept.where("doc_id = 3").count() == 1 and kept.where("doc_id IS NULL").count() == 1
    assert kept.count() > 0


@pytest.mark.parametrize("name", ["exact_dedup", "minhash_dedup"])
def test_rows_with_null_or_repeated_ids_have_their_own_decision(spark, name):
    a, b, c, d = (" ".join(f"{x}{i}" for i in range(30)) for x in "abcd")
    rows = [(1, a), (1, b), (2, a), (3, c), (3, d), (None, c), (None, "x y z"), (None, "x y z"), (4, b), (4, b)]
    schema = spark.read.parquet(f"{D}/documents.parquet").schema
    docs = spark.createDataFrame([(i, t, "en", "s", len(t)) for i, t in rows], schema)
    kept = [(r["doc_id"], r["text"]) for r in dict(cp.STAGES)[name](spark, docs, D).collect()]
    want = [(2, a), (4, b)] if name == "exact_dedup" else [(1, a), (1, b)]
    assert sorted(kept, key=repr) == sorted([*want, (3, c), (3, d), (None, "x y z")], key=repr)


@pytest.mark.parametrize("name", [n for n, _ in cp.STAGES])
def test_stage_on_long_texts_and_clashing_columns(spark, name):
    words = " ".join(f"w{i % 977}" for i in range(40_000))
    rows = [(1, words, "en", "s", len(words), 1, "x"), (2, "mail bob@mail.org to them", "en", "s", 25, 2, "y"), (3, words, "en", "s", len(words), 3, "z")]
    docs = spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long, __row long, __found string")
    out = dict(cp.STAGES)[name](spark, docs, D)
    if name == "packing":
        assert {r["doc_id"] for r in out.collect()} == {1, 2, 3}
        return
    assert out.columns == docs.columns
    got = {r["doc_id"]: r for r in out.collect()}
    assert set(got) == {"exact_dedup": {2, 3}, "minhash_dedup": {1, 2}}.get(name, {1, 2, 3})
    assert all(got[r[0]]["__row"] == r[5] and got[r[0]]["__found"] == r[6] for r in rows if r[0] in got)


def test_run_leaves_the_last_stage_only(spark):
    from sortruns.llm.common import ensure_checkpoint_dir

    root = Path(re.sub("^file:/*", "/", ensure_checkpoint_dir(spark)))
    before = set(root.glob("pipeline-*"))
    cp.run(spark, D).count()
    (folder,) = set(root.glob("pipeline-*")) - before
    assert [f.name for f in folder.iterdir()] == [cp.STAGES[-1][0]]
