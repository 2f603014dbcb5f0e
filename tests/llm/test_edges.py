"""Repeated and null ids, hot groups, limits, and plain versions of the trained and the dealt operators."""

import itertools
import random

import numpy as np
import pytest
from pyspark.sql import functions as F

from reachcover.llm import decontam, embedding, minhash, mixing, quality, sharding, substrings, textmap, toxicity
from reachcover.llm.components import components


def docs(spark, rows):
    return spark.createDataFrame(rows, "doc_id long, text string")


# op2
def test_repeated_vector_ids_do_not_depend_on_partitions(spark):
    g = np.random.default_rng(1)
    rows = [(i % 40, f"l{i % 2}", g.standard_normal(8).round(1).tolist(), "x", 1.0) for i in range(200)]
    rows += [(i, "l0", [1.0] * 8, "x", 1.0) for i in (3, 3, 500, 501)] + [(None, "l0", [1.0] * 8, "x", 1.0)]
    d = spark.createDataFrame(rows, "vec_id long, label string, embedding array<double>, kept string, n_links double")
    got = [sorted(map(str, embedding.link(d.repartition(n)).collect())) for n in (1, 5, 13)]
    assert got[0] == got[1] == got[2] and len(got[0]) == len(rows)
    best = {}
    for i, label, v, *_ in rows:
        if i is not None:
            x = np.array(v)
            x = x / np.abs(x).max()
            best[i] = min(best.get(i, ("~", b"")), (label, (x / np.sqrt(x @ x)).tobytes()))
    unit = {i: (label, np.frombuffer(b)) for i, (label, b) in best.items()}
    links = {i: sum(j != i and lj == li and x @ y >= 0.98 for j, (lj, y) in unit.items()) for i, (li, x) in unit.items()}
    assert {r.vec_id: r.n_links for r in embedding.link(d).collect() if r.vec_id is not None} == links


def test_recall_of_one_large_group(spark):
    g = np.random.default_rng(4)
    base = g.standard_normal(32)
    rows = [(i, "a", (base + 0.03 * g.standard_normal(32)).tolist()) for i in range(900)] + [(2000 + i, "a", g.standard_normal(32).tolist()) for i in range(900)]
    d = spark.createDataFrame(rows, "vec_id long, label string, embedding array<double>")
    assert embedding.audit_recall(d, embedding.link(d).select("vec_id", "n_links")) >= 0.9


# op4
def brute_links(rows, size, similarity=80):
    """(n_shingles, component of the document) by all pairs; rows with one id are one document, linked by any of its texts."""
    sets = []
    for i, t in rows:
        w = minhash.words(t)
        sets.append((i, {tuple(w)} if 0 < len(w) < size else {tuple(w[k : k + size]) for k in range(len(w) - size + 1)} if w else set()))
    parent = {i: i for i, _ in rows if i is not None}

    def root(x):
        while parent[x] != x:
            x = parent[x]
        return x

    for (i, a), (j, b) in itertools.combinations(sets, 2):
        if i is not None and j is not None and a and b and 100 * len(a & b) >= similarity * len(a | b):
            x, y = sorted((root(i), root(j)))
            parent[y] = x
    return sorted((str(i), len(s), str(None if i is None else root(i))) for i, s in sets)


@pytest.mark.parametrize("bucket", [2, 64])
def test_minhash_of_a_hot_group_and_odd_ids(spark, monkeypatch, bucket):
    monkeypatch.setattr(minhash, "BUCKET_TEST", bucket)
    g = random.Random(5)
    base = [f"w{i}" for i in range(60)]

    def near(k):
        w = list(base)
        for _ in range(k):
            w[g.randrange(len(w))] = f"x{g.randrange(10**6)}"
        return " ".join(w)

    rows = [(1000 + i, near(i % 6)) for i in range(90)]  # a hot group, partly over and partly under the threshold
    rows += [(i, " ".join(f"v{g.randrange(400)}" for _ in range(30))) for i in range(60)]
    rows += [(7, near(0)), (7, "quite another text of its own here"), (8, "quite another text of its own here"), (7, near(0))]
    rows += [(None, near(0)), (None, None), (900, None), (901, ""), (902, "one"), (903, "one")]
    got = sorted((str(r.doc_id), r.n_shingles, str(r.component_id)) for r in minhash.link(docs(spark, rows).repartition(6), 2).collect())
    assert got == brute_links(rows, 2)
    assert all(r.kept for r in minhash.link(docs(spark, rows), 2).where("doc_id is null").collect())


# op6
def test_decontamination_edges(spark):
    bench = spark.createDataFrame([("b1", "one two three four five six seven eight nine ten eleven"), ("b1", "one two three four five six seven eight nine ten eleven"), ("b2", "lone pair"), (None, "x y")], "item_id string, text string")
    long = "filler " * 200_000 + "One, two THREE four five six seven eight nine ten! " + "filler " * 10
    rows = [(1, long), (2, None), (2, None), (3, ""), (None, "a lone  PAIR here"), (4, "lone pairs; a clone pair"), (5, "ten eleven"), (6, "lone pair lone pair")]
    d = docs(spark, rows).selectExpr("*", "'x' as items", "1 as n_hit")
    got = {(r.doc_id, r.n_words): r for r in decontam.scan(d, bench).collect()}
    assert got[1, 200_020].n_hit == 10 and got[1, 200_020].n_items == 1
    assert [r.n_hit for k, r in got.items() if k[0] is None] == [2] and got[6, 4].n_hit == 4
    assert all(got[k].n_hit == 0 for k in ((2, 0), (3, 0), (4, 5), (5, 2)))
    assert decontam.scan(d, bench).count() == len(rows) and decontam.scan(d.limit(0), bench).count() == 0
    none = decontam.scan(d, bench.limit(0)).collect()
    assert len(none) == len(rows) and all(r.n_hit == 0 for r in none)
    kept = decontam.drop_contaminated(d, bench)
    assert kept.columns == d.columns and sorted(str(r.doc_id) for r in kept.collect()) == ["2", "2", "3", "4", "5"]
    with pytest.raises(ValueError, match="words"):
        decontam.bench_items(bench, limit=20)


def test_matcher_memory_stays_within_its_figure():
    g = random.Random(3)
    words = [f"{g.randrange(20_000):x}" for _ in range(20_000)]
    m = decontam.Matcher([("a", " ".join(words))], 10)
    assert m.automaton.get_stats()["total_size"] <= 1100 * len(words)
    assert m.hits(decontam.words_of(" ".join(["zz", *words[50:61], "zz"])))[0] == set(range(1, 12))


# op9
def test_windows_differ_where_one_hash_agrees(spark, monkeypatch):
    """With a first hash that says nothing, the second one still tells windows apart."""
    from reachcover.llm import wordhash

    real = wordhash.xxhash.xxh3_64_intdigest
    monkeypatch.setattr(wordhash.xxhash, "xxh3_64_intdigest", lambda w, seed=0: real(w, seed) if seed else 7)
    known, other = wordhash.WordHashes(), wordhash.WordHashes(1)
    a, b = [b"a"] * 50, [b"b"] * 50
    assert wordhash.runs(known.of(a), 50)[0] == wordhash.runs(known.of(b), 50)[0]
    assert wordhash.runs(other.of(a), 50)[0] != wordhash.runs(other.of(b), 50)[0]


def test_repeated_rows_with_other_texts(spark):
    p = " ".join(f"p{i}" for i in range(60))
    rows = [(1, "a " + p), (2, p + " b"), (2, "short"), (2, p + " b"), (None, p)]
    got = sorted((str(r.doc_id), r.n_words, r.n_removed) for r in substrings.remove(docs(spark, rows)).collect())
    assert got == [("1", 61, 0), ("2", 1, 0), ("2", 61, 60), ("2", 61, 60), ("None", 60, 0)]


# op3, op5
def test_training_samples_are_bounded(spark):
    d = docs(spark, [(1, "b"), (1, "a"), (1, "c"), (2, "x" * 50), (3, None), (4, "y" * 50)]).selectExpr("doc_id as __id", "text as __text", "1 as __y")
    rows = {r["__id"]: r["__text"] for r in textmap.within_bytes(d).collect()}
    assert rows == {1: "a", 2: "x" * 50, 3: None, 4: "y" * 50}
    some = textmap.within_bytes(d, 60).collect()
    assert sum(len(r["__text"] or "") for r in some) <= 60 and 1 <= len(some) < 4
    labels = spark.createDataFrame([(i % 5, i % 2, i % 2) for i in range(30)], "doc_id long, quality int, toxic int")
    many = docs(spark, [(i % 5, f"text {i % 3} bad" if i % 2 else "fine words") for i in range(200)]).withColumn("lang", F.lit("en"))
    assert textmap.within_bytes(quality.sample(many, labels)).count() <= 5 and textmap.within_bytes(toxicity.sample(many, labels)).count() <= 5
    assert quality.score(many, labels).count() == toxicity.score(many, labels).count() == 200


def test_toxicity_on_rows_that_training_did_not_see(spark):
    d, labels = (spark.read.parquet(f"/root/testdata/sf0.1/{t}.parquet") for t in ("documents", "labels"))
    got = toxicity.evaluate(d, labels)
    assert got["toxic"] >= 20 and got["clean"] >= 100
    assert got["recall"] >= 0.9 and got["false_positives"] <= 0.02


def test_network_gradients_equal_differences():
    net, g = quality.ByteNet(3), np.random.default_rng(0)
    parts = [quality.cut_halves(bytes(g.integers(32, 120, n, dtype=np.uint8))) for n in (10, 500, 900)]
    y = np.array([1, 0, 1], np.float32)
    starts = np.concatenate([[0], np.cumsum([len(p) for p in parts])[:-1]]).astype(np.int64)

    def loss():
        z = net.logits(np.concatenate(parts), starts).astype(np.float64)
        return float(np.mean(np.log1p(np.exp(-np.where(y == 1, z, -z)))))

    grads = net.gradients(parts, y)
    for name in ("v", "d", "c", "U", "b", "W"):
        p = net.p[name]
        for at in sorted({int(k) for k in np.argsort(-np.abs(grads[name]).ravel())[:4]}):
            old, step = p.flat[at], 1e-2
            p.flat[at] = old + step
            up = loss()
            p.flat[at] = old - step
            down = loss()
            p.flat[at] = old
            assert (up - down) / (2 * step) == pytest.approx(float(grads[name].flat[at]), rel=0.15, abs=2e-4), name


def test_network_equals_a_plain_forward_pass():
    net = quality.ByteNet(5)
    for text in ("", "short", "ab cd " * 200, "é" * 700):
        raw = text.encode()
        n = max(2, -(-len(raw) // quality.HALF))
        buf = np.zeros(n * quality.HALF + quality.WIDTH, np.uint8)
        buf[: len(raw)] = np.frombuffer(raw, np.uint8)
        best = np.full((n, quality.FILTERS), -np.inf)
        for h in range(n):
            for at in range(0, quality.HALF, quality.STRIDE):
                x = net.p["E"][buf[h * quality.HALF + at : h * quality.HALF + at + quality.WIDTH]].reshape(-1)
                best[h] = np.maximum(best[h], x @ net.p["W"])
        chunks = [np.maximum(np.maximum(best[k], best[k + 1]) + net.p["b"], 0) for k in range(n - 1)]
        hidden = np.max([np.maximum(c @ net.p["U"] + net.p["c"], 0) for c in chunks], axis=0)
        want = 1 / (1 + np.exp(-(hidden @ net.p["v"] + net.p["d"][0])))
        assert net.scores([text])[0] == pytest.approx(want, abs=1e-4)


# op7
def brute_cost(supply, capacity, cost):
    def go(s, room):
        if s == len(supply):
            return 0
        best = None
        for split in itertools.product(*[range(min(supply[s], r) + 1) for r in room]):
            if sum(split) == supply[s]:
                rest = go(s + 1, tuple(r - x for r, x in zip(room, split)))
                if rest is not None:
                    c = rest + sum(x * cost[s][t] for t, x in enumerate(split))
                    best = c if best is None else min(best, c)
        return best

    return go(0, tuple(capacity))


def test_flows_equal_brute_force():
    g = random.Random(9)
    for _ in range(40):
        supply, capacity = [g.randint(0, 4) for _ in range(g.randint(1, 3))], [g.randint(0, 5) for _ in range(g.randint(1, 3))]
        cost = [[g.randint(0, 3) for _ in capacity] for _ in supply]
        if sum(supply) > sum(capacity):
            with pytest.raises(ValueError):
                sharding.min_cost_flow(supply, capacity, cost)
            continue
        flow = sharding.min_cost_flow(supply, capacity, cost)
        assert [sum(v for (s, _), v in flow.items() if s == k) for k in range(len(supply))] == supply
        assert all(sum(v for (_, t), v in flow.items() if t == k) <= c for k, c in enumerate(capacity))
        assert sum(v * cost[s][t] for (s, t), v in flow.items()) == brute_cost(supply, capacity, cost)


def test_rows_lie_where_the_flow_puts_their_middle(spark):
    rows = [(i if i % 3 else None, "x" * (i * 7 % 40)) for i in range(300)]
    got = sharding.reshard(docs(spark, rows), 4, old_shards=3, rows_per_block=16).collect()
    supply = [sum(r.size for r in got if r.old_shard == s) for s in range(3)]
    flow = sharding.min_cost_flow(supply, sharding.equal_capacities(sum(supply), 4), [[int(s != t) for t in range(4)] for s in range(3)])
    longest = max(r.size for r in got)
    for s in range(3):
        for t in range(4):
            assert abs(sum(r.size for r in got if (r.old_shard, r.shard) == (s, t)) - flow.get((s, t), 0)) <= 2 * longest
    assert sum(r.size for r in got if r.old_shard != r.shard) <= sharding.moved_bytes(flow) + 12 * longest


# op10
def test_words_are_trimmed_of_any_white_space(spark):
    texts = ["\tfoo bar", "foo bar\n", "foo bar", "\x0b foo \r\n bar \x0c", "", "   ", None]
    got = [r.n for r in docs(spark, list(enumerate(texts))).orderBy("doc_id").select(mixing.word_count().alias("n")).collect()]
    assert got == [2, 2, 2, 2, 1, 1, 1]


def test_exponents_equal_plain_bisection(spark):
    tokens = [1000, 300, 40, 3]
    shares = spark.createDataFrame([(str(i), t) for i, t in enumerate(tokens)], "__source string, __tokens long")
    p = np.array(tokens) / sum(tokens)
    weights = lambda a: p**a / (p**a).sum()
    entropy = lambda a: -(weights(a) * np.log(weights(a))).sum()
    repeats = lambda a: (p ** (a - 1)).max() / (p ** (a - 1)).min()

    def bisect(ok):
        lo, hi = 0.0, 1.0
        for _ in range(60):
            mid = (lo + hi) / 2
            lo, hi = (mid, hi) if ok(mid) else (lo, mid)
        return lo

    assert mixing.find_exponent(shares, None, 1.1) == pytest.approx(bisect(lambda a: entropy(a) >= 1.1), abs=1e-6)
    assert mixing.find_exponent(shares, 2.0) == pytest.approx(bisect(lambda a: repeats(a) > 2.0), abs=1e-6)
    # both: the entropy as far as the repetition limit allows
    assert mixing.find_exponent(shares, 2.0, 1.3) == mixing.find_exponent(shares, 2.0)


def test_a_tiny_source_is_not_read_without_end(spark):
    d = spark.createDataFrame([(i, "w " * 50, "big") for i in range(50)] + [(99, "w", "tiny")], "doc_id long, text string, source string")
    got = mixing.mix(d, entropy=0.69, rows_per_block=16).groupBy("source").count().collect()
    assert {r.source: r["count"] for r in got}["tiny"] <= 2
    with pytest.raises(ValueError, match="max_epochs"):
        mixing.mix(d, entropy=0.69, max_epochs=None, budget=10**10)


# shared parts
def test_components_of_a_long_path(spark):
    ids = list(range(200))
    random.Random(2).shuffle(ids)
    got = components(spark.createDataFrame(list(zip(ids, ids[1:])), "a long, b long")).collect()
    assert len(got) == 200 and {r.component for r in got} == {0}


def test_a_cluster_must_name_its_shared_folder(monkeypatch):
    from reachcover import session

    class Conf:
        def get(self, *a):
            return None

    class Cluster:
        conf = Conf()

        class sparkContext:
            master = "spark://host:7077"

    with pytest.raises(ValueError, match="spark.checkpoint.dir"):
        session.shared_folder(Cluster())


def test_pipeline_on_awkward_rows(spark, tmp_path):
    import corpus_pipeline as P

    toxic = "vile gruk insult"
    rows = [(i, f"clean words number {i} and more of them {i * 7}", "en", "a" if i % 3 else None) for i in range(60)]
    rows += [(100 + i, f"{toxic} text {i}", "en", "b") for i in range(30)]
    rows += [(200, None, None, None), (201, "", "en", "a"), (202, "   ", "en", "a"), (None, "no id at all", "en", "a"), (203, "same same", "en", "a"), (203, "same same", "en", "a")]
    schema = "doc_id long, text string, lang string, source string"
    d = spark.createDataFrame([(*r, len(r[1] or ""), "s", 5) for r in rows], schema + ", n_chars int, shard string, kept int")
    d.write.parquet(str(tmp_path / "documents.parquet"))
    spark.createDataFrame([(i, 1, int(i >= 100)) for i in [*range(60), *range(100, 130)]], "doc_id long, quality int, toxic int").write.parquet(str(tmp_path / "labels.parquet"))
    spark.createDataFrame([("q1", "clean words number 5 and more of them 35"), ("q2", None)], "item_id string, text string").write.parquet(str(tmp_path / "benchmark.parquet"))
    out = P.run(spark, str(tmp_path)).collect()
    ids = [r.doc_id for r in out]
    assert not any(i is not None and 100 <= i < 130 for i in ids) and 5 not in ids
    assert {i for i in range(60) if i != 5} <= set(ids) and {200, 201, 202, 203, None} <= set(ids)
    assert all(r.shard_before == "s" and r.kept == 5 for r in out) and {r.shard for r in out} <= set(range(8))
    empty = tmp_path / "empty"
    for t in ("documents", "labels", "benchmark"):
        spark.read.parquet(str(tmp_path / f"{t}.parquet")).limit(0).write.parquet(str(empty / f"{t}.parquet"))
    assert P.run(spark, str(empty)).count() == 0
