"""The stages of the corpus pipeline, each against a plain computation over what the stage before it kept."""

import base64
import hashlib
import os
import re
from collections import Counter

import numpy as np
import pytest

pytest.importorskip("delaywatch.llm")
corpus_pipeline = pytest.importorskip("corpus_pipeline")
_tokenizer_assets = pytest.importorskip("delaywatch._tokenizer_assets")
from delaywatch import session  # noqa: E402
from delaywatch.llm import common, toxicity  # noqa: E402

SF = "/root/testdata/sf0.001"
WORD = re.compile(r"[^\x20\x09-\x0D]+")


def kept_of_copies(rows):
    """Smallest id of each class of texts, by all pairs that share a shingle."""
    sets = []
    for r in rows:
        w = WORD.findall(re.sub("[A-Z]", lambda m: m[0].lower(), r.text or ""))
        sets.append({tuple(w[i : i + 5]) for i in range(max(1, len(w) - 4))} if w else set())
    root = list(range(len(rows)))

    def top(i):
        while root[i] != i:
            i = root[i]
        return i

    holders = {}
    for i, x in enumerate(sets):
        for t in x:
            holders.setdefault(t, []).append(i)
    for i, x in enumerate(sets):
        for j, n in Counter(j for t in x for j in holders[t] if j < i).items():
            if 100 * n >= 75 * len(x | sets[j]):
                root[max(top(i), top(j))] = min(top(i), top(j))
    return [rows[i].doc_id for i in range(len(rows)) if top(i) == i]


def test_stages(spark, tmp_path):
    import tiktoken

    docs = spark.read.parquet(f"{SF}/documents.parquet")
    tables = [docs.collect()]
    for name, stage in corpus_pipeline.STAGES:
        stage(spark, docs, SF).write.parquet(f"{tmp_path}/{len(tables)}")
        docs = spark.read.parquet(f"{tmp_path}/{len(tables)}")
        tables.append(docs.orderBy("doc_id").collect())
        if len(tables) < 5:
            assert docs.columns == list(corpus_pipeline.COLUMNS)
    given, clean, distinct, mixed, coded = tables
    model = toxicity.train(spark.read.parquet(f"{SF}/documents.parquet"), spark.read.parquet(f"{SF}/labels.parquet"))
    assert [r.doc_id for r in clean] == sorted(r.doc_id for r in given if model.score(r.text) < 0.7)
    assert [r.doc_id for r in distinct] == kept_of_copies(clean)
    # Each source's words come within a document of its target; copies of a document are whole and two at most.
    size = {r.doc_id: len(WORD.findall(r.text or "")) for r in distinct}
    sources = sorted({r.source for r in distinct}, key=lambda s: (s is None, s))
    held = {s: sum(size[r.doc_id] for r in distinct if r.source == s) for s in sources}
    weight = {s: (3, 1, 2)[i % 3] for i, s in enumerate(sources)}
    goal, rest, free = {}, 1.5 * sum(held.values()), set(sources)
    while free:
        share = {s: rest * weight[s] / sum(weight[f] for f in free) for s in free}
        full = {s for s in free if share[s] > 2 * held[s]} or free
        goal |= {s: min(share[s], 2 * held[s]) for s in full}
        rest -= sum(goal[s] for s in full)
        free -= full
    taken = Counter()
    for r in mixed:
        taken[r.source] += size[r.doc_id]
    assert max(Counter(r.doc_id for r in mixed).values()) <= 2
    assert all(abs(taken[s] - goal[s]) <= max(size[r.doc_id] for r in distinct if r.source == s) for s in sources)
    with open(_tokenizer_assets.path("byte_bpe_50k.tiktoken"), "rb") as f:
        ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, f)}
    enc = tiktoken.Encoding("own", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=ranks, special_tokens={})
    want = []
    for r in mixed:
        ids = np.array(enc.encode_ordinary(r.text or ""), "<u4")
        want.append((r.doc_id, len(ids), hashlib.sha256(ids.tobytes()).hexdigest(), hashlib.sha256((r.text or "").encode()).hexdigest()))
    assert sorted((r.doc_id, r.n_tokens, r.ids_sha256, r.decoded_sha256) for r in coded) == sorted(want)
    assert os.listdir(tmp_path)


def test_distinct_leaves_texts_in_place_and_no_tables(spark, tmp_path, monkeypatch):
    monkeypatch.setattr("delaywatch.session.shared_dir", lambda _: f"file://{tmp_path}")
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    got = corpus_pipeline.distinct(spark, docs, SF)
    plan = got._jdf.queryExecution().executedPlan().toString()
    assert "BroadcastHashJoin" in plan and "hashpartitioning" not in plan
    assert [x.split("-")[0] for x in os.listdir(tmp_path)] == ["odd"]
    assert sorted(r.doc_id for r in got.collect()) == kept_of_copies(docs.orderBy("doc_id").collect())
    # With many ids the texts are shuffled; of rows that share an id, those of which any stays do.
    monkeypatch.setattr(corpus_pipeline, "SENT_IDS", 0)
    more = spark.createDataFrame([(1, "a b c d e f"), (2, "a b c d e f"), (2, "another text altogether"), (3, "a b c d e f"), (None, "a b c d e f")], "doc_id long, text string").selectExpr("*", "'en' as lang", "'s' as source", "0 as n_chars").select(*corpus_pipeline.COLUMNS)
    got = corpus_pipeline.distinct(spark, more, SF).collect()
    assert sorted((r.doc_id or 0, r.text) for r in got) == [(0, "a b c d e f"), (1, "a b c d e f"), (2, "a b c d e f"), (2, "another text altogether")]


def test_stages_on_odd_rows(spark):
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    odd = spark.createDataFrame([(None, None, None, None, None), (-1, "", "en", None, 0), (-2, "same words stand here twice over", "en", "s", 32), (-2, "same words stand here twice over", "en", "s", 32)], docs.select(*corpus_pipeline.COLUMNS).schema)
    for d, least in ((odd, 1), (odd.where("false"), 0)):
        for name, stage in corpus_pipeline.STAGES:
            d = stage(spark, d, SF)
        rows = d.collect()
        assert len(rows) >= least and Counter(r.doc_id for r in rows)[-2] <= 2


def test_driver_gives_native_memory_back(spark, monkeypatch):
    assert session.trim(spark)
    calls = []
    monkeypatch.setattr(session, "trim", calls.append)
    session.discard(session.materialize(spark.range(3), "three"))
    assert len(calls) == 1
    monkeypatch.setattr(common, "trim", calls.append)
    common.ease(spark)
    assert len(calls) == 2
