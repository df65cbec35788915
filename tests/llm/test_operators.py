"""Each operator against brute force on small rows, with nulls, ties, repeated rows, empty tables and odd columns."""

import base64
import hashlib
import math
import pickle
import random
import zlib
from collections import Counter
from itertools import product

import numpy as np
import pytest

pytest.importorskip("delaywatch.llm")
from delaywatch.llm import bpe, chat, embeddings, html, jaccard, lempel_ziv, mixing, sharding, token_files, toxicity  # noqa: E402
from delaywatch.session import ship  # noqa: E402

_tokenizer_assets = pytest.importorskip("delaywatch._tokenizer_assets")
WORDS = "alpha beta gamma delta epsilon zeta eta theta iota kappa".split()
LONG = " ".join(WORDS[(i * i + i // 7) % 10] for i in range(3000))
TEXTS = [None, "", "  \n ", "Alpha beta", "a  b\n\n c's ñandú 北京 \U0001f600", LONG, LONG, LONG + " tail", "one two three four five six seven", "x" * 5000]


@pytest.fixture(scope="module")
def docs(spark):
    ship(spark)
    rows = [(i, t, None if i == 3 else f"s{i % 2}", 1) for i, t in enumerate(TEXTS)] + [(5, LONG, "s1", 1), (None, "no key", "s0", 1)]
    return spark.createDataFrame(rows, "doc_id long, text string, source string, k int")


def test_sharding(docs):
    got = sharding.assign_shards(docs, shards=5).collect()
    by = {}
    for r in got:
        by.setdefault(r.shard, []).append(r.slot)
    assert len(got) == 12 and all(sorted(v) == list(range(len(v))) for v in by.values())
    assert max(map(len, by.values())) - min(map(len, by.values())) <= 1
    assert sharding.assign_shards(docs.where("false")).count() == 0


def test_sharding_flow_probes_clockwise():
    assert sharding.flow([3, 1], [[0, 1], [1, 0]], [2, 2]) == [(0, 0, 2, 0, 0), (1, 0, 1, 1, 0), (0, 2, 3, 1, 1)]


def test_toxicity(spark):
    ship(spark)
    rows = [(i, " ".join(WORDS[(i + j) % 10] for j in range(20)) + (" dreadful" if i % 3 == 0 else "")) for i in range(120)] + [(900, None), (901, "")]
    d = spark.createDataFrame(rows, "doc_id long, text string")
    labels = spark.createDataFrame([(i, int(i % 3 == 0)) for i in range(120)], "doc_id long, toxic int")
    model = toxicity.train(d, labels)
    got = {r.doc_id: r.score for r in toxicity.score(d, model).collect()}
    assert all((got[i] >= 0.7) == (i % 3 == 0) for i in range(120)) and got[900] == got[901] < 0.7
    assert toxicity.score(d.where("false"), model).count() == 0


def test_toxicity_counts_all_words():
    # Each word alone is ordinary; toxic texts repeat words of one stem.
    stem = [f"kor{a}{b}" for a in "abdeg" for b in "ilmn"]
    other = [f"{c}{a}{b}" for c in ("fal", "mun", "tep") for a in "abdeg" for b in "ilmn"]
    rng = np.random.default_rng(3)

    def text(toxic):
        return " ".join([*rng.choice(other, 40), *(rng.choice(stem, 6) if toxic else rng.choice(stem, rng.integers(0, 2)))])

    rows = [(text(i % 4 == 0), int(i % 4 == 0)) for i in range(400)]
    counts = {}
    for x, y in rows[:200]:
        for w in x.split():
            counts.setdefault(w, [0, 0])[y] += 1
    model = toxicity.estimate((w, *c) for w, c in counts.items())
    model.weights, model.offset = toxicity.logistic([(model.features(x), y) for x, y in rows[200:300]])
    hit = [(model.score(x) >= 0.7) == y for x, y in rows[300:]]
    assert sum(hit) >= 98
    once, twice = model.features("fal korai"), model.features("fal korai korai")
    assert twice[1] > once[1] and model.score("") == 0 and model.features("x" * 200)[0] <= 10


def test_chat_is_least_cost(spark):
    roles = ("system", "user", "assistant", None)

    def least(turns):
        best = {"": 0}
        for r in turns:
            new = {}
            for s, c in best.items():
                for cost, _, after, _, _ in chat.moves(s, r):
                    new[after] = min(new.get(after, 10**9), c + cost)
            best = new
        return min(best.values())

    cases = [c for n in (1, 2, 3, 4) for c in product(roles, repeat=n)]
    rows = [(i, t, r, f"t{t}") for i, c in enumerate(cases) for t, r in enumerate(c)] + [(5000, t, ("user", "assistant")[t % 2], "x") for t in range(2500)]
    got = chat.repair(spark.createDataFrame(rows, "conv_id long, turn long, role string, text string"))
    cost = {r.conv_id: r.c for r in got.groupBy("conv_id").agg({"cost": "sum"}).withColumnRenamed("sum(cost)", "c").collect()}
    assert all(cost[i] == least(c) for i, c in enumerate(cases)) and cost[5000] == 0
    for r in chat.render(got.where("conv_id < 5000")).collect():
        shown = [a for a, _ in chat.turns_of(r.text)]
        assert all(b in chat.LEGAL[a] for a, b in zip(["", *shown], shown))


def test_chat_chunks_agree_with_whole_conversations(spark, monkeypatch):
    r = random.Random(4)
    roles = ["user", "assistant", "system", None, "tool"]
    rows = [(c, t, r.choice(roles), r.choice(["a", "", None, "b c"])) for c in [None, *range(40), 2**60 + 1] for t in range(r.choice([1, 2, 3, 9, 40]))]
    spread = spark.createDataFrame(rows, "conv_id long, turn long, role string, text string")
    want = chat.repair(spread).collect()
    monkeypatch.setattr(chat, "CHUNK", 7)
    got = chat.repair(spread).collect()
    key = lambda x: (x.conv_id is not None, x.conv_id or 0, x.seq)
    pick = lambda x: [(y.conv_id, y.turn, y.seq, y.role) for y in sorted(x, key=key)]
    assert pick(got) == pick(want) and len(got) == len(rows)
    for c in {x[0] for x in rows}:
        best = min(costs_of(sorted((x for x in rows if x[0] == c), key=lambda x: x[1])))
        for found in (want, got):
            assert sum(x.cost for x in found if x.conv_id == c) == best
            assert "".join(x.piece for x in sorted(found, key=key) if x.conv_id == c).endswith("<|end|>\n")


def costs_of(turns):
    costs = [0] + [chat.NEVER] * 3
    for x in turns:
        costs = chat.step(costs, chat.known(x[2]))
    return costs


@pytest.mark.parametrize("shape", ["chain", "hub", "random", "none"])
def test_components(spark, shape):
    from delaywatch.llm.common import connected_components

    r = random.Random(2)
    edges = {"chain": [(i, i + 1) for i in range(300)], "hub": [(7, i) for i in range(300)], "random": [(r.randrange(400), r.randrange(400)) for _ in range(250)], "none": [(3, 3), (None, 4)]}[shape]
    up = {}

    def top(v):
        while up.setdefault(v, v) != v:
            v = up[v]
        return v

    for a, b in edges:
        if a is not None and a != b:
            x, y = top(a), top(b)
            up[max(x, y)] = min(x, y)
    got = {x.v: x.root for x in connected_components(spark.createDataFrame(edges, "a long, b long")).collect()}
    assert got == {v: top(v) for v in up}


def test_chat_cuts_by_position(spark, monkeypatch):
    ship(spark)
    held = []
    # Null ids, null and repeated turns: 5000 rows that values of turn don't part.
    rows = [(None, None if i % 2 else 3, ("user", "assistant", None)[i % 3], f"t{i % 7}") for i in range(4000)] + [(None, None, "user", "same")] * 1000 + [(1, t, ("user", "assistant")[t], "x") for t in range(2)]
    d = spark.createDataFrame(rows, "conv_id long, turn long, role string, text string")
    cut = chat.materialize

    def seen(df, tag):
        out = cut(df, tag)
        held.append(out.groupBy(chat.F.expr(f"i div {chat.CHUNK}")).count().agg({"count": "max"}).first()[0])
        return out

    monkeypatch.setattr(chat, "materialize", seen)
    got = chat.repair(d).orderBy("seq").collect()
    mine = [r for r in got if r.conv_id is None]
    assert len(got) == 5002 and [r.seq for r in mine] == list(range(5000)) and max(held) <= chat.CHUNK
    key = lambda t, r: ((t is not None, t or 0), (r is not None, r or ""))
    assert [key(r.turn, r.role) for r in mine] == sorted(key(r[1], r[2]) for r in rows if r[0] is None)
    costs = [0] + [chat.NEVER] * 3
    for r in mine:
        costs = chat.step(costs, chat.known(r.role))
    assert sum(r.cost for r in mine) == min(costs) and sum(r.piece.endswith("<|end|>\n") for r in got) == 2


def test_html(spark):
    ship(spark)
    page = "<html><body><nav>Menu</nav><div class='cookie-notice'>ok</div><article><h1>T{0}</h1><p>Fish &amp; <b>ch</b>ips {0}<p>x<ul><li>a<li>b</ul></article><div id=comments><p>no</p></div><footer>f</footer>"
    rows = [(i, "http://h.example/", page.format(i), 1) for i in range(9)] + [(20, None, None, 1), (21, "odd", "", 1), (22, "odd", "<p>alone<script>var a='</p>'</script>", None), (None, None, "<p>no key", 1), (3, "http://h.example/", page.format(3), 1)]
    d = spark.createDataFrame(rows, "page_id long, url string, html string, k int")
    out = html.extract_pages(d).collect()
    got = {r.page_id: r.text for r in out}
    assert got[3] == "T3 Fish & chips 3 x a b" and got[20] == got[21] == "" and got[22] == "alone" and got[None] == "no key" and len(out) == len(rows)
    assert all(r.n_chars == len(r.text) for r in out) and html.extract_pages(d.where("false")).count() == 0
    w = html.infer([html.parse(f"<p>{i}</p>" + "<b>x</b>" * i) for i in range(3)])
    assert html.expression(w) == "<p> #PCDATA </p> (<b> x </b>)+?"


def test_html_keeps_what_one_page_has():
    page = "<body><div class=top><p>Same on all</p></div><h1>T{0}</h1><p>Own story {0}</p>{1}</body>"
    own = ["", "<blockquote><p>Q</p></blockquote>", "<section><h2>Once</h2><p>Only here</p></section>", "<div class=special><div><p>All of it</p></div></div>", "", "", ""]
    got = html.texts([page.format(i, x) for i, x in enumerate(own)])
    assert got == ["T0 Own story 0", "T1 Own story 1 Q", "T2 Own story 2 Once Only here", "T3 Own story 3 All of it", "T4 Own story 4", "T5 Own story 5", "T6 Own story 6"]


def test_html_of_copies_of_one_article():
    # More is the same than differs, so what is the same is not taken for the host's template.
    page = "<body><div><p>One long story that every copy tells in the same words</p><p>Read {0} times</p></div></body>"
    got = html.texts([page.format(i) for i in range(6)])
    assert got == [f"One long story that every copy tells in the same words Read {i} times" for i in range(6)]


def test_html_is_read_through_the_wrapper():
    # No element or class names the boilerplate: only the alignment with other pages tells it, for two pages as for many.
    page = "<body><div class=zq><p>Acme portal, since 1999</p></div><div class=xv><h1>T{0}</h1><p>A long own story of {0}, told here</p></div><div class=yy><p>Terms apply</p></div></body>"
    for n in (2, 3, 8):
        many = html.texts([page.format(i) for i in range(n)])
        assert many == [f"T{i} A long own story of {i}, told here" for i in range(n)]
    alone = html.texts([page.format(0)])
    assert alone == ["Acme portal, since 1999 T0 A long own story of 0, told here Terms apply"]


def test_html_of_any_depth():
    deep = "<div>" * 3000 + "<p>deep</p>" + "</div>" * 3000
    assert html.texts([deep, None, ""]) == ["deep", "", ""]


def test_html_class_words_of_wrappers():
    def text(page):
        return html.texts([page])[0]

    side = "<div class='sidebar'>S</div>"
    assert text(f"<html class='no-menu'><body class='right-sidebar nav-below-header'><p>A</p>{side}</body></html>") == "A"
    assert text(f"<body><div id='page' class='with-sidebar'><p>A</p>{side}</div></body>") == "A"
    assert text(f"<body><div class='right-sidebar'><p>A</p>{side}</div></body>") == "A"
    assert text(f"<div class='right-sidebar'><div><main class='has-comments'><p>A</p></main></div>{side}</div>") == "A"
    assert text(f"<div class='right-sidebar'><article class='post comments-open social'><p>A</p></article>{side}</div>") == "A"
    assert text("<article class='post'><p>A</p></article><div class='comments'><article class='comment'>no, and longer</article></div>") == "A"
    assert text("<p>A<svg width='1' /> B</p><math/><p>C</p><svg><text>no</text></svg>") == "A B C"
    assert text("<div class='cookie-notice'>no</div><p>A</p>") == "A" and text("<div class='menu'>no</div>") == ""


def test_jaccard(docs):
    got = {(r.doc_id, r.n_shingles): r.component_id for r in jaccard.classes(docs).collect()}
    by_id = {k[0]: v for k, v in got.items()}
    assert by_id[5] == by_id[6] == by_id[7] == 5 and by_id[0] == 0 and by_id[1] == 1 and by_id[3] == 3 and by_id[8] == 8
    assert {k[0]: k[1] for k in got}[8] == 3 and {k[0]: k[1] for k in got}[3] == 1 and jaccard.classes(docs).count() == 12
    assert jaccard.classes(docs.where("false")).count() == 0


def test_mixing(docs):
    got = mixing.balance(docs).collect()
    assert len(got) == 12 and all(0 <= r.copies <= 2 for r in got) and mixing.balance(docs.where("false")).count() == 0
    sources = docs.sparkSession.createDataFrame([("a", 100, 0), ("b", 100, 1), (None, 100, 2)], "s string, total long, i long")
    goals = {r.s: r.goal for r in mixing.targets(sources, (3, 1, 2), 1.5, 2).collect()}
    assert goals["a"] == 200 and abs(goals["b"] - 250 / 3) < 1e-9 and abs(goals[None] - 500 / 3) < 1e-9


def test_mixing_leaves_texts_in_place(spark):
    rows = [(i, "w " * (i % 7), "abc"[i % 3]) for i in range(120)] + [(7, "same words here", "a")] * 9 + [(None, None, None)]
    d = spark.createDataFrame(rows, "doc_id long, text string, source string").repartition(5)
    plan = mixing.balance(spark.read.parquet("/root/testdata/sf0.001/documents.parquet"), keep=("text",))._jdf.queryExecution().executedPlan().toString()
    assert "BroadcastHashJoin" in plan and "hashpartitioning" not in plan and "rangepartitioning" not in plan
    found = mixing.balance(d, keep=("text",)).collect()
    assert sorted(((r.doc_id, r.text, r.source) for r in found), key=str) == sorted(rows, key=str)
    # Copies of all documents of a size are those of the rounded running sum of rates, largest first.
    kinds = Counter((r.source, r["size"], r.rate) for r in found)
    for s in {r.source for r in found}:
        run = 0.0
        for _, z, rate in sorted((k for k in kinds if k[0] == s), key=lambda k: -k[1]):
            before, run = run, run + rate * kinds[s, z, rate]
            copies = [r.copies for r in found if (r.source, r["size"]) == (s, z)]
            assert abs(sum(copies) - (math.floor(run + 0.5) - math.floor(before + 0.5))) <= (abs(run % 1 - 0.5) < 1e-4 or abs(before % 1 - 0.5) < 1e-4)
            assert all(math.floor(rate) <= c <= math.ceil(rate + 1e-6) for c in copies)
    again = mixing.balance(d.repartition(2), keep=("text",)).collect()
    key = lambda r: (str(r.doc_id), r.text or "", r.copies)
    assert sorted(map(key, found)) == sorted(map(key, again))


def test_toxicity_model_stays_packed_in_the_driver(spark):
    d = spark.createDataFrame([(i, f"good word{i % 9} day" if i % 3 else f"vile curse{i % 5} day") for i in range(90)], "doc_id long, text string")
    labels = d.selectExpr("doc_id", "cast(doc_id % 3 = 0 as int) as toxic")
    model = toxicity.train(d, labels)
    assert isinstance(model.gram, toxicity.Stored) and "held" not in vars(model.gram) and "held" not in vars(pickle.loads(pickle.dumps(model)).gram)
    got = {r.doc_id: r.score for r in toxicity.score(d, model).collect()}
    assert "held" not in vars(model.gram) and got == {i: model.score(t) for i, t in d.collect()}


def test_embeddings(spark):
    ship(spark)
    rng = np.random.default_rng(1)
    base = rng.normal(size=(40, 8))
    x = np.concatenate([base + 0.05 * rng.normal(size=base.shape) for _ in range(5)])
    rows = [(i, v.tolist(), i % 2) for i, v in enumerate(x)] + [(500, x[0].tolist(), 0), (501, [0.0] * 8, 0), (502, None, 0), (503, [float("nan")] * 8, 1), (504, x[0].tolist(), None)]
    got = {r.vec_id: r for r in embeddings.link(spark.createDataFrame(rows, "vec_id long, embedding array<double>, label int")).collect()}
    y = np.concatenate([x, x[:1]])
    ids, lab = [*range(200), 500], np.array([*(i % 2 for i in range(200)), 0])
    u = y / np.linalg.norm(y, axis=1, keepdims=True)
    hit = (u @ u.T >= 0.98) & (lab[:, None] == lab)
    np.fill_diagonal(hit, False)
    assert [got[i].n_links for i in ids] == hit.sum(1).tolist() and len(got) == 205
    reach = np.eye(len(ids), dtype=bool) | hit
    for _ in range(8):
        reach = reach @ reach
    assert [got[i].component_id for i in ids] == [min(ids[j] for j in np.flatnonzero(r)) for r in reach]
    assert all(got[i].n_links == 0 and got[i].kept for i in (501, 502, 503, 504))


def test_embeddings_of_any_width_and_key(spark):
    ship(spark)
    rows = [(1, [1.0, 0.0, 0.0], "a"), (2, [1.0, 0.01, 0.0], "a"), (3, [1.0, 0.0], "a"), (4, [1.0, 0.01], "a"), (5, [0.0, 1.0], "a"), (6, [1.0], "a"), (7, [2.0], "a"), (8, [-1.0], "a"), (9, [], "a")]
    rows += [(None, [1.0, 0.02], "a"), (None, [0.0, 3.0, 0.0], "b"), (None, [0.0, 3.0, 0.01], "b"), (10, [1.0, None], "a"), (11, [1.0, 0.0], None), (12, [1.0, 0.0], "b")]
    rows = [(k, v, x, "other") for k, v, x in rows]
    d = spark.createDataFrame(rows, "vec_id long, embedding array<double>, label string, rep string")
    got = sorted((r.vec_id or 0, r.n_links, r.component_id or 0, r.kept) for r in embeddings.link(d).collect())
    # Of the three null keys one is linked with 3 and 4, and two are linked with each other only.
    assert got[:3] == [(0, 1, 0, True), (0, 1, 0, True), (0, 2, 3, False)]
    assert got[3:] == [(1, 1, 1, True), (2, 1, 1, False), (3, 2, 3, True), (4, 2, 3, False), (5, 0, 5, True), (6, 1, 6, True), (7, 1, 6, False), (8, 0, 8, True), (9, 0, 9, True), (10, 0, 10, True), (11, 0, 11, True), (12, 0, 12, True)]
    assert embeddings.link(d.where("false")).count() == 0 and embeddings.link(d.where("vec_id = 9")).first().component_id == 9


def test_token_files(spark, docs, tmp_path):
    from tokenizers import Tokenizer

    path = _tokenizer_assets.path("byte_bpe_50k.json")
    t = Tokenizer.from_file(path)
    folder = token_files.write(docs, path, pattern=_tokenizer_assets.PATTERN, folder=f"file://{tmp_path}/a")
    got = sorted(token_files.read(spark, folder, payload=True).collect(), key=lambda r: r.start)
    rows = sorted(docs.collect(), key=lambda r: (r.doc_id is not None, r.doc_id or 0))
    start = 0
    for g, r in zip(got, rows):
        ids = np.array(t.encode(r.text or "", add_special_tokens=False).ids + [2], "<u4")
        assert (g.key, g.start, g.n_tokens, g.ids_crc32) == (r.doc_id, start, len(ids), zlib.crc32(ids.tobytes()))
        start += len(ids)
    assert token_files.lookup(folder, 8).tolist() == t.encode(TEXTS[8]).ids + [2] and token_files.lookup(folder, 77) is None
    assert token_files.read(spark, token_files.write(docs.where("false"), path, folder=f"file://{tmp_path}/b")).count() == 0


def test_token_files_match_added_tokens(spark, tmp_path):
    from tokenizers import Tokenizer

    ship(spark)
    path = _tokenizer_assets.path("byte_bpe_50k.json")
    t = Tokenizer.from_file(path)
    token = next(iter(t.get_added_tokens_decoder().values())).content
    texts = ["plain text", f"a {token} b", token, f"x{token}{token} y", f" {token[:-1]} end", "", f"\n{token}\n\n"]
    d = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    folder = token_files.write(d, path, pattern=_tokenizer_assets.PATTERN, folder=f"file://{tmp_path}/c")
    got = sorted(token_files.read(spark, folder, payload=True).collect(), key=lambda r: r.start)
    assert [np.frombuffer(g.ids, "<u4").tolist() for g in got] == [t.encode(x, add_special_tokens=False).ids + [2] for x in texts]


ODD = ["", " ", "a", " a", "a ", "\n", "\nab cd", "ab cd\n", "ab\ncd ef's, gh", "ab  cd", "ab \n cd", "don't don't, (don't)\nxy", "caf\u00e9 \u00f1and\u00fa caf\u00e9.", "\u5317\u4eac ab \U0001f600", "a\u00a0b \u00d7", "\x00\x7f ab", "x" * 100 + " y" * 3, "'s 's a's", "12 1 2, 3\n4"]


def test_token_files_cut_only_new_runs(monkeypatch):
    from tokenizers import Tokenizer

    path = _tokenizer_assets.path("byte_bpe_50k.json")
    t = Tokenizer.from_file(path)
    want = [np.array(t.encode(x, add_special_tokens=False).ids, "<u2").tobytes() for x in ODD]
    for words, runs in ((0, 0), (5, 3), (1000, 1000)):
        monkeypatch.setattr(token_files, "MEMO_WORDS", words)
        monkeypatch.setattr(token_files, "MEMO_RUNS", runs)
        w = token_files.Words(path, _tokenizer_assets.PATTERN, 2)
        assert w.ids(ODD) == want and w.ids(ODD[::-1]) == want[::-1] and [w.ids([x])[0] for x in ODD] == want
    cut, own = [], w.encoder.cut
    w.encoder.cut = lambda x: cut.append(x) or own(x)
    text = " ".join(f"{a}, {b}" for a in WORDS for b in WORDS)
    assert w.ids([text]) == w.ids([text]) and sum(map(len, cut)) < 1.2 * len(set(text.split(" "))) * 8 < len(text)


def test_perfect_hash():
    keys = np.arange(1, 20_001, dtype=np.uint64) * np.uint64(0x9E3779B97F4A7C15)
    h = token_files.PerfectHash.build(keys, np.arange(20_000))
    assert sorted(h.slots(keys).tolist()) == list(range(20_000)) and (h.get(keys) == np.arange(20_000)).all()
    assert (h.get(keys + np.uint64(1)) >= 0).mean() < 0.001


def test_bpe(docs):
    import tiktoken

    with open(_tokenizer_assets.path("byte_bpe_50k.tiktoken"), "rb") as f:
        ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, f)}
    enc = tiktoken.Encoding("own", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=ranks, special_tokens={})
    got = bpe.code(docs, _tokenizer_assets.path("byte_bpe_50k.tiktoken"), _tokenizer_assets.PATTERN, keep=("doc_id", "text")).collect()
    for r in got:
        ids = np.array(enc.encode_ordinary(r.text or ""), "<u4")
        assert r.n_tokens == len(ids) and r.ids_sha256 == hashlib.sha256(ids.tobytes()).hexdigest() and r.decoded_sha256 == hashlib.sha256((r.text or "").encode()).hexdigest()
    assert len(got) == 12
    assert bpe.merge(b"x" * 300, ranks) == enc.encode_ordinary("x" * 300)


def test_bpe_merges_words_together(monkeypatch):
    import tiktoken

    ranks = bpe.load_ranks(_tokenizer_assets.path("byte_bpe_50k.tiktoken"))
    enc = tiktoken.Encoding("own", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=ranks, special_tokens={})
    rng = np.random.default_rng(4)
    words = [bytes(rng.choice(np.frombuffer(b" aeinst\xc3\xa9\x00,", np.uint8), rng.integers(1, 70)).tolist()) for _ in range(3000)]
    monkeypatch.setattr(bpe, "ROWS", 100)
    want = [np.array(bpe.merge(w, ranks), "<u4").tobytes() for w in words]
    assert bpe.Merges(ranks).many(words) == want
    few = {b: i for i, b in enumerate([b"a", b"b", b"aa", b"ab", b"aab"])}
    assert [np.frombuffer(x, "<u4").tolist() for x in bpe.Merges(few).many([b"aaab", b"abab", b"baaa", b"aab"])] == [bpe.merge(x, few) for x in (b"aaab", b"abab", b"baaa", b"aab")]
    monkeypatch.setattr(bpe, "merge_short", None)  # no word of a text is merged alone
    texts = [*ODD, LONG, " ".join(f"zq{i}xv" for i in range(300))]
    for size in (0, 7, 1000):
        monkeypatch.setattr(bpe, "WORDS", size)
        monkeypatch.setattr(bpe, "RUNS", size)
        coder = bpe.Coder(ranks, {" ab": np.array(enc.encode_ordinary(" ab"), "<u4").tobytes()}, _tokenizer_assets.PATTERN)
        for some in (texts, texts[::-1]):
            got = coder.encode(some)
            assert [np.frombuffer(x, "<u4").tolist() for x in got] == [enc.encode_ordinary(x) for x in some]
            assert [coder.decode(x) for x in got] == [x.encode() for x in some]


def test_lempel_ziv(docs):
    d = docs.where("doc_id is not null and source is not null").dropDuplicates(["doc_id"])
    rows = d.orderBy("doc_id").collect()
    got = sorted(lempel_ziv.compare_edits(d, part_rows=3).collect())
    assert len(got) == len(rows)
    for i, (g, r) in enumerate(zip(got, rows)):
        own, nxt = r.text or "", rows[(i + 1) % len(rows)].text or ""
        new, sig = lempel_ziv.edited(own, nxt), lambda t: lempel_ziv.signature(lempel_ziv.least(lempel_ziv.phrases(t)))
        assert (g.n_chars, g.edited_sha256) == (len(own), hashlib.sha256(new.encode()).hexdigest())
        assert g.fingerprint == sig(own).tobytes().hex() and g.edited_fingerprint == sig(new).tobytes().hex()
        assert g.near_next == lempel_ziv.likeness(sig(own), sig(nxt))


def test_fingerprints_are_those_of_compare_edits(docs):
    d = docs.where("doc_id is not null and source is not null").dropDuplicates(["doc_id"])
    own = {r.doc_id: r.fingerprint for r in lempel_ziv.compare_edits(d).collect()}
    assert {r.doc_id: r.fingerprint for r in lempel_ziv.fingerprints(d).collect()} == own and len(own) > 5


def test_jaccard_against_all_pairs(spark, monkeypatch):
    ship(spark)
    monkeypatch.setattr(jaccard, "BLOCK", 16)
    rng = np.random.default_rng(5)
    texts = []
    for b in range(4):
        base = [f"b{b}w{i}" for i in range(120)]
        for _ in range(60):  # edits of up to 6 words: overlaps on both sides of 75 %
            own = list(base)
            for at in rng.integers(0, 120, rng.integers(0, 7)):
                own[at] = f"e{rng.integers(0, 10**6)}"
            texts.append(" ".join(own))
    sets = [{tuple(w[i : i + 5]) for i in range(len(w) - 4)} for w in map(str.split, texts)]
    root = list(range(len(texts)))

    def top(i):
        while root[i] != i:
            i = root[i]
        return i

    for i, x in enumerate(sets):
        for j in range(i):
            if 4 * len(x & sets[j]) >= 3 * len(x | sets[j]):
                root[max(top(i), top(j))] = min(top(i), top(j))
    d = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    got = {r.doc_id: (r.n_shingles, r.component_id) for r in jaccard.classes(d).collect()}
    assert got == {i: (len(x), top(i)) for i, x in enumerate(sets)} and len({c for _, c in got.values()}) > 4
