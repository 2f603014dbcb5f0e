"""Each operator against a brute-force version, an exact round trip or held-out accuracy, and on awkward input."""

import hashlib
import random
import re
import zlib

import numpy as np
import pytest

from reachcover.llm import components, decontam, embedding, minhash, mixing, pii, quality, sharding, substrings, tokens, toxicity

LONG = "lorem ipsum dolor " * 4000
AWKWARD = [(1, None), (2, ""), (3, "   \n"), (4, "one"), (5, LONG), (6, LONG), (7, "same same"), (7, "same same"), (None, "no id here"), (8, "Grüße 漢字 <|endoftext|> x")]


def docs(spark, rows, extra=True):
    d = spark.createDataFrame([(i, t, "en", None if i is None else f"s{i % 3}") for i, t in rows], "doc_id long, text string, lang string, source string")
    return d.selectExpr("*", "1 as n_words", "'x' as shard", "doc_id as key", "2 as kept") if extra else d


@pytest.fixture(scope="module")
def corpus(spark, sf):
    return spark.read.parquet(f"{sf}/documents.parquet")


@pytest.fixture(scope="module")
def labels(spark, sf):
    return spark.read.parquet(f"{sf}/labels.parquet")


@pytest.fixture(scope="module")
def awkward(spark):
    return docs(spark, AWKWARD)


@pytest.fixture(scope="module")
def bench(spark):
    return spark.createDataFrame([("b1", "The quick brown fox jumps over the lazy dog and runs away"), ("b2", "short item"), ("b3", None), ("b4", ""), (None, "lost words"), ("b5", "Short, item!")], "item_id string, text string")


# op1
def test_base_spans():
    t = "Mail a.b+c@mail1.example.com, 10.0.0.255 and 300.1.1.1; card 4111-1111-1111-1111, call +1 (504) 555-2652."
    e, ip, card, phone = pii.base_spans(t)
    assert [t[a:b] for a, b in e] == ["a.b+c@mail1.example.com"] and [t[a:b] for a, b in ip] == ["10.0.0.255"]
    assert [t[a:b] for a, b in card] == ["4111-1111-1111-1111"] and [t[a:b] for a, b in phone] == ["+1 (504) 555-2652"]


def test_base_spans_equal_plain_patterns():
    g = random.Random(4)
    plain = [r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+", r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)", r"[0-9]([\x20-]?[0-9])+", r"\+[0-9][\x20().0-9-]+[0-9]"]
    tests = [lambda s: True, lambda s: all(int(p) <= 255 for p in s.split(".")), lambda s: 13 <= len(pii.digits(s)) <= 19 and pii.luhn(pii.digits(s)), lambda s: 9 <= len(pii.digits(s)) <= 15]
    for _ in range(3000):
        t = "".join(g.choice("a1.@-+ ()0925") for _ in range(g.randint(0, 60)))
        want = [[m.span() for m in re.finditer(p, t) if ok(m.group())] for p, ok in zip(plain, tests)]
        assert pii.base_spans(t) == want, t


def test_contexts_find_unseen_identifiers(spark):
    rows = [(i, f"text {i} please call hotline now at +1 504 555 {1000 + i} or write") for i in range(40)]
    rows += [(100 + i, f"other {i} please call hotline now at 504 555 77{i:02d} or write") for i in range(5)]
    rows += [(200 + i, f"order number {4000000 + i} was shipped") for i in range(40)]
    got = {r.doc_id: r for r in pii.find(docs(spark, rows)).collect()}
    assert all(got[i].n_phone == 1 and got[i].n_added == 0 for i in range(40))
    assert all(got[100 + i].n_added == 1 and got[100 + i].spans.startswith("phone:") and got[100 + i].n_phone == 0 for i in range(5))
    assert all(got[200 + i].spans == "" for i in range(40))
    hidden = {r.doc_id: r.text for r in pii.mask(docs(spark, rows), pii.find(docs(spark, rows))).collect()}
    assert hidden[0] == "text 0 please call hotline now at [phone] or write"


def test_pii_awkward(spark, awkward):
    assert pii.find(awkward).count() == len(AWKWARD) and pii.find(awkward.limit(0)).count() == 0
    pii.base_spans("a" * 200_000 + "1" * 200_000)  # linear


# op2
def test_embedding_links_equal_brute_force(spark):
    g = np.random.default_rng(3)
    base = g.standard_normal((300, 16))
    x = np.concatenate([base, base[:60] + 0.04 * g.standard_normal((60, 16)), np.repeat(base[:1], 40, 0), base[:20] * 3])
    lab = np.concatenate([np.arange(300) % 2, np.arange(60) % 2, np.zeros(40, int), np.arange(20) % 2])
    rows = [(i, [float(v) for v in r], int(q)) for i, (r, q) in enumerate(zip(x, lab))]
    rows += [(900, None, 1), (901, [0.0] * 16, 1), (902, [float("nan")] * 16, 1), (903, rows[0][1], None), (904, [None] * 16, 0), (905, [1.0, 0.0], 0), (0, rows[0][1], 0)]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<double>, label int")
    got = {r.vec_id: r for r in embedding.link(df).collect()}
    u = x / np.linalg.norm(x, axis=1, keepdims=True)
    adj = (u @ u.T >= 0.98) & (lab[:, None] == lab[None])
    assert all(got[i].n_links == adj[i].sum() - 1 for i in range(len(x)))
    assert all(got[i].n_links == 0 and got[i].component_id == i and got[i].kept for i in range(900, 906))
    assert embedding.link(df).count() == len(rows) and embedding.audit_recall(df, embedding.link(df)) >= 0.9
    assert embedding.link(df.limit(0)).count() == 0


def test_split_shards_lose_nothing(spark, monkeypatch):
    monkeypatch.setattr(embedding, "MAX_SHARD", 40)
    g = np.random.default_rng(5)
    x = np.ones((150, 8)) + 0.02 * g.standard_normal((150, 8))
    df = spark.createDataFrame([(i, r.tolist(), 1) for i, r in enumerate(x)], "vec_id long, embedding array<double>, label int")
    u = x / np.linalg.norm(x, axis=1, keepdims=True)
    got = {r.vec_id: r.n_links for r in embedding.link(df).collect()}
    assert [got[i] for i in range(150)] == ((u @ u.T >= 0.98).sum(1) - 1).tolist()


def test_components(spark):
    e = spark.createDataFrame([(i + 1, i) for i in range(30)] + [(100, 101), (200, 200)], "a long, b long")
    got = {r.node: r.component for r in components.components(e).collect()}
    assert got == {**{i: 0 for i in range(31)}, 100: 100, 101: 100}


# op3
def test_quality_held_out_accuracy(spark):
    big = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    marks = spark.read.parquet("/root/testdata/sf0.01/labels.parquet")
    rows = quality.score(big, marks).join(marks, "doc_id").where("held_out").collect()
    good = [r.predicted == r.quality for r in rows]
    assert len(rows) > 40 and sum(good) / len(good) >= 0.85
    assert all(r.held_out == (zlib.crc32(str(r.doc_id).encode()) % 5 == 0) for r in rows)


def test_quality_reads_the_whole_text_and_awkward_input(spark, awkward, labels):
    net = quality.ByteNet()
    a, b = net.scores(["x" * 50_000 + "tail one", "x" * 50_000 + "%%% &&& $$$"])
    assert a != b
    assert np.allclose(net.scores(["ab", None, ""])[1], net.scores([""])[0])
    assert quality.score(awkward, labels).count() == len(AWKWARD)
    assert quality.score(awkward, labels.limit(0)).first().score == 0.5 and quality.score(awkward.limit(0), labels).count() == 0


# op4
def brute_components(rows, k, similarity=80):
    sets = {}
    for i, t in rows:
        w = minhash.words(t)
        sets[i] = {tuple(w[j : j + k]) for j in range(len(w) - k + 1)} if len(w) >= k else ({tuple(w)} if w else set())
    comp = {i: i for i in sets}

    def find(x):
        while comp[x] != x:
            x = comp[x]
        return x

    keys = sorted(sets)
    for n, i in enumerate(keys):
        for j in keys[:n]:
            if sets[i] and sets[j] and 100 * len(sets[i] & sets[j]) >= similarity * len(sets[i] | sets[j]):
                a, b = find(i), find(j)
                comp[max(a, b)] = min(a, b)
    return {i: (len(sets[i]), find(i)) for i in sets}


@pytest.mark.parametrize("k", [2, 5])
def test_minhash_equals_brute_force(spark, corpus, k):
    g = random.Random(2)
    rows = [(r.doc_id, r.text) for r in corpus.collect()]
    base = [f"w{i}" for i in range(120)]
    for n in range(60):  # a family around one text: some links, some just below the threshold
        w = list(base)
        for _ in range(g.randint(0, 14)):
            w[g.randrange(len(w))] = f"n{n}_{g.random()}"
        rows.append((10_000 + n, " ".join(w)))
    got = {r.doc_id: (r.n_shingles, r.component_id) for r in minhash.link(docs(spark, rows, False), size=k).collect()}
    assert got == brute_components(rows, k)


def test_minhash_awkward(spark, awkward):
    got = {r.doc_id: r for r in minhash.link(awkward).collect()}
    assert got[1].n_shingles == got[2].n_shingles == 0 and got[2].component_id == 2 and got[6].component_id == 5
    kept = [r.doc_id for r in minhash.drop_near_copies(awkward).collect()]
    assert 6 not in kept and None in kept and {1, 2, 3, 4, 5} <= set(kept)
    assert minhash.link(awkward.limit(0)).count() == 0


# op5
def test_toxicity_finds_planted_words(spark):
    big = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    marks = spark.read.parquet("/root/testdata/sf0.01/labels.parquet")
    rows = toxicity.score(big, marks).join(marks, "doc_id").collect()
    clean = [r for r in rows if r.toxic_score >= 0.5 and r[-1] == 0]
    found = [r for r in rows if r["toxic_score"] >= 0.5]
    assert len(found) >= 30 and len(clean) <= 2


def test_chain_passes_probabilities_on():
    g = random.Random(1)
    bags, y = [], []
    for _ in range(400):
        bad = g.random() < 0.4
        bags.append({f"w{g.randrange(50)}" for _ in range(10)} | ({f"vile{g.randrange(5)}"} if bad else set()))
        y.append((bad, bad))
    c = toxicity.Chain(["a", "b"]).fit(bags, np.array(y), np.arange(400) % 3)
    assert len(c.passes[1]) == 1 and c.passes[1][0] != 0
    p = toxicity._scorer(c)(["vile1 w3 w4", "w1 w2", None])
    assert p[0, 1] > 0.5 > p[1, 1] and p[2, 1] < 0.5


def test_toxicity_awkward(spark, awkward, labels):
    assert toxicity.score(awkward, labels).count() == len(AWKWARD)
    assert toxicity.score(awkward, labels.limit(0)).where("toxic").count() == 0
    assert toxicity.drop_toxic(awkward.limit(0), labels).columns == awkward.columns


# op6
def test_decontamination_equals_brute_force(spark, bench):
    passage = "the QUICK, brown fox jumps over the lazy dog and runs away"
    rows = [(1, f"before {passage} after"), (2, "quick brown fox"), (3, "x short ITEM y short-item"), (4, None), (5, ""), (6, "Ä short Item ä")]
    got = {r.doc_id: r for r in decontam.scan(docs(spark, rows), bench).collect()}
    assert (got[1].n_words, got[1].n_hit, got[1].n_items) == (14, 12, 1)
    assert (got[2].n_hit, got[3].n_hit, got[3].n_items, got[6].n_hit) == (0, 4, 2, 2)
    assert got[4].n_words == got[5].n_words == 0
    assert got[3].items_sha256 == hashlib.sha256(b"b2,b5").hexdigest()
    s = got[1].spans[0]
    assert rows[0][1][s.start : s.end] == passage
    assert [r.doc_id for r in decontam.drop_contaminated(docs(spark, rows), bench).collect()] == [2, 4, 5]
    cut = {r.doc_id: r.text for r in decontam.cut_or_drop(docs(spark, rows), bench, "cut").collect()}
    assert cut[1] == "before  after" and cut[2] == rows[1][1]


def test_decontamination_on_the_corpus(spark, corpus, sf):
    items = [(r.item_id, r.text) for r in spark.read.parquet(f"{sf}/benchmark.parquet").collect()]
    own = {i: decontam.windows_of(decontam.words_of(t), 10) for i, t in items}
    got = {r.doc_id: r for r in decontam.scan(corpus, spark.read.parquet(f"{sf}/benchmark.parquet")).collect()}
    for r in corpus.collect():
        w = decontam.words_of(r.text)
        hit, who = set(), set()
        for i, ws in own.items():
            for n in {len(x.split()) for x in ws}:
                for k in range(len(w) - n + 1):
                    if b" ".join(w[k : k + n]) in ws:
                        hit.update(range(k, k + n))
                        who.add(i)
        assert (got[r.doc_id].n_words, got[r.doc_id].n_hit, got[r.doc_id].n_items) == (len(w), len(hit), len(who))


def test_decontamination_checks_its_broadcast(bench):
    with pytest.raises(ValueError):
        decontam.bench_items(bench, limit=3)


# op7
def test_flow_moves_the_fewest_bytes():
    f = sharding.min_cost_flow([10, 4, 1], [5, 5, 5], [[int(s != t) for t in range(3)] for s in range(3)])
    assert sharding.moved_bytes(f) == 5 and f[0, 0] == 5
    assert sum(v for (s, t), v in f.items() if t == 2) == 5
    f = sharding.min_cost_flow([3, 3], [3, 3], [[9, 1], [1, 9]])
    assert f == {(0, 1): 3, (1, 0): 3}
    with pytest.raises(ValueError):
        sharding.min_cost_flow([5], [4], [[0]])


def test_resharding(spark, corpus, awkward, tmp_path):
    rows = sharding.reshard(corpus, rows_per_block=32).collect()
    assert len(rows) == corpus.count() and {r.shard for r in rows} == set(range(8))
    per = {s: sorted(r.slot for r in rows if r.shard == s) for s in range(8)}
    assert all(v == list(range(len(v))) for v in per.values())
    total = {s: sum(r.size for r in rows if r.shard == s) for s in range(8)}
    assert max(total.values()) - min(total.values()) <= 2 * max(r.size for r in rows)
    carried = sharding.reshard(corpus, carry=True, rows_per_block=32)
    assert {(r.doc_id, r.shard, r.slot) for r in carried.collect()} == {(r.doc_id, r.shard, r.slot) for r in rows}
    sharding.rewrite(carried, str(tmp_path / "out"))
    assert spark.read.parquet(str(tmp_path / "out")).count() == len(rows)
    assert sharding.reshard(awkward).count() == len(AWKWARD) and sharding.reshard(awkward.limit(0)).count() == 0
    # a column that is called shard already stays under another name
    kept = sharding.reshard(awkward, carry=True)
    assert kept.columns == [*["shard_before" if c == "shard" else c for c in awkward.columns], "shard", "slot"]
    assert {r.shard_before for r in kept.collect()} == {"x"}


# op8
def test_prefix_counts_equal_the_library(spark):
    from tokenizers import Tokenizer

    path, pattern = tokens.vocabulary()
    lib, own = Tokenizer.from_file(path), tokens.counter(path, pattern)
    count = lambda t: len(lib.encode(t, add_special_tokens=False).ids)
    g = random.Random(3)
    for _ in range(150):
        t = "".join(g.choice("ab thing'rsll  \n\t12.%&é漢ñ") for _ in range(g.randint(0, 40)))
        assert own.prefix_counts(t) == [count(t[:i]) for i in range(len(t) + 1)]
    for t in ("a<|endoftext|>b", "<|endof<|endoftext|>", "x" * 3000, "=-" * 500):
        assert own.count(t) == count(t)
    t = "The quick brown fox'll jump  over it"
    assert count(t[: own.fit(t, 5)]) <= 5


def test_token_query(spark, corpus, awkward):
    from tokenizers import Tokenizer

    lib = Tokenizer.from_file(tokens.vocabulary()[0])
    got = {r.doc_id: r for r in tokens.count_tokens(corpus).collect()}
    for r in corpus.collect():
        assert (got[r.doc_id].n_tokens, got[r.doc_id].n_bytes) == (len(lib.encode(r.text, add_special_tokens=False).ids), len(r.text.encode()))
    assert tokens.count_tokens(awkward).count() == len(AWKWARD) and tokens.count_tokens(awkward.limit(0)).count() == 0
    cut = tokens.truncate(docs(spark, [(1, "hello world again"), (2, None)]), 2).orderBy("doc_id").collect()
    assert [r.text for r in cut] == ["hello world", None]
    table = tokens.prefix_table(docs(spark, [(1, "hello world again")]))
    assert [(r.budget, r.n_chars) for r in tokens.count_by_budget(table, [0, 2, 9]).orderBy("budget").collect()] == [(0, 0), (2, 11), (9, 17)]


# op9
def brute_removal(rows, n):
    words = {i: substrings.split(t) for i, t in rows}
    first = {}
    for i in sorted(words):
        for k in range(len(words[i]) - n + 1):
            first.setdefault(tuple(words[i][k : k + n]), i)
    out = {}
    for i, w in words.items():
        gone = set()
        for k in range(len(w) - n + 1):
            if first[tuple(w[k : k + n])] < i:
                gone.update(range(k, k + n))
        out[i] = (len(w), len(gone), hashlib.sha256(b" ".join(x for k, x in enumerate(w) if k not in gone)).hexdigest())
    return out


@pytest.mark.parametrize("n", [50, 7])
def test_substrings_equal_brute_force(spark, corpus, n):
    g = random.Random(6)
    rows = [(r.doc_id, r.text) for r in corpus.collect()]
    shared = [f"p{i}" for i in range(80)]
    rows += [(5000 + k, " ".join([f"a{k}"] * g.randint(0, 5) + shared[g.randint(0, 20) : 80 - g.randint(0, 15)] + [f"b{k}"])) for k in range(30)]
    got = {r.doc_id: (r.n_words, r.n_removed, r.kept_sha256) for r in substrings.remove(docs(spark, rows), n).collect()}
    assert got == brute_removal(rows, n)


def test_substrings_awkward_and_levels(spark, awkward):
    got = [r for r in substrings.remove(awkward, with_text=True).collect()]
    by = {r.doc_id: r for r in got}
    assert len(got) == len(AWKWARD) and by[6].n_removed == by[6].n_words == 12000 and by[5].n_removed == 0 and by[6].kept == ""
    assert substrings.remove(awkward.limit(0)).count() == 0
    text = " ".join(f"u{i}" for i in range(450))
    longest = {r.doc_id: r.length for r in substrings.longest_repeats(docs(spark, [(1, text), (2, "x " + text), (3, "y z")]), 50).collect()}
    assert longest[1 if 1 in longest else 2] == 400


# op10
def test_mixing_weights_and_streams(spark):
    rows = [(i, "w " * 10, "big") for i in range(800)] + [(1000 + i, "w " * 10, "mid") for i in range(100)] + [(2000 + i, "w " * 10, None) for i in range(100)]
    d = spark.createDataFrame(rows, "doc_id long, text string, source string")
    got = mixing.mix(d, rows_per_block=64).collect()
    n = {s: sum(r.source == s for r in got) for s in ("big", "mid", None)}
    assert n["big"] == 800 and n["mid"] == 200 and n[None] == 200
    assert {r.doc_id for r in got} == {r[0] for r in rows}
    share = mixing.find_exponent(d.selectExpr("coalesce(source, '-') as __source").groupBy("__source").count().selectExpr("__source", "count * 10 as __tokens"), max_epochs=2.0)
    assert (8.0) ** (1 - share) == pytest.approx(2.0, rel=1e-4)
    for s in n:
        pos = sorted((r.source_pos, r.tokens) for r in got if r.source == s)
        assert pos[0][0] == 0 and all(a + t == b for (a, t), (b, _) in zip(pos, pos[1:]))
    fixed = mixing.mix(d, budget=2000, max_epochs=4.0, rows_per_block=64).collect()
    assert abs(sum(r.tokens for r in fixed) - 2000) <= 30
    even = mixing.mix(d, entropy=np.log(3) - 1e-3, max_epochs=None, rows_per_block=64).select("source", "weight").distinct().collect()
    assert max(r.weight for r in even) < 0.40


def test_mixing_awkward(spark, awkward):
    assert {r.doc_id for r in mixing.mix(awkward).collect()} == {i for i, _ in AWKWARD}
    assert mixing.mix(awkward, carry=True).columns == awkward.columns and mixing.mix(awkward.limit(0)).count() == 0


# pipeline
def test_pipeline_stages(spark, sf):
    import corpus_pipeline as P

    assert [n for n, _ in P.STAGES] == ["toxicity", "near_dedup", "decontamination", "mixing", "sharding"]
    d = spark.read.parquet(f"{sf}/documents.parquet")
    names, seen = d.columns, [d]
    for _, f in P.STAGES[:-1]:
        seen.append(f(spark, seen[-1], sf).cache())
        assert seen[-1].columns == names
    bench = spark.read.parquet(f"{sf}/benchmark.parquet")
    assert decontam.scan(seen[3], bench).where("n_hit > 0").count() == 0
    rows = [(r.doc_id, r.text) for r in seen[1].collect()]
    assert {r.doc_id for r in seen[2].collect()} == {i for i, (_, c) in brute_components(rows, 5).items() if i == c}
    assert {r.doc_id for r in seen[4].collect()} == {r.doc_id for r in seen[3].collect()}
    last = P.STAGES[-1][1](spark, seen[-1], sf)
    assert last.columns == [*names, "shard", "slot"] and last.count() == seen[-1].count()
