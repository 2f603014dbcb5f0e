"""The operators do the whole job where they once stopped short."""

from reachcover.llm import pii, quality, sharding, substrings


def docs(spark, rows):
    return spark.createDataFrame(rows, "doc_id long, text string")


def test_contexts_with_a_third_unseen_and_rounds_to_the_end(spark):
    rows = [(i, f"text {i} please call hotline now at +1 504 555 {1000 + i} or write") for i in range(40)]
    rows += [(100 + i, f"other {i} please call hotline now at 504 555 77{i:02d} or write") for i in range(20)]
    for step, (old, new, place) in enumerate(((77, 81, "zeta desk"), (81, 82, "omega code"), (82, 83, "kappa line"))):
        rows += [(1000 * (step + 1) + i, f"{place} {place} 504 555 {old}{i:02d} by post") for i in range(20)]
        rows += [(1000 * (step + 1) + 100 + i, f"{place} {place} 504 555 {new}{i:02d} by post") for i in range(10)]
        rows += [(1000 * (step + 1) + 200 + i, f"{place} {place} 504 555 {new}{i:02d} by post") for i in range(10, 20)]
    valid = [n for n in range(4111111111110000, 4111111111110200) if pii.luhn(str(n))][:20]
    rows += [(9000 + i, f"he paid with number {n} once") for i, n in enumerate(valid)]
    rows += [(9100 + i, f"he paid with number {n + 1} once") for i, n in enumerate(valid)]
    got = {r.doc_id: r for r in pii.find(docs(spark, rows)).collect()}
    assert all(got[100 + i].n_added == 1 for i in range(20))
    assert all(r.n_added == 1 and r.spans.startswith("phone:") for i, r in got.items() if 1000 <= i < 9000)
    assert all(r.n_added == 0 for i, r in got.items() if i < 40 or i >= 9000)


def test_longest_repeats_of_copies(spark):
    text = " ".join(f"u{i}" for i in range(450))
    part = " ".join(f"u{i}" for i in range(120))
    rows = [(1, text), (2, text), (3, "x " + part), (4, "y z"), (5, " ".join(f"v{i}" for i in range(60))), (6, None)]
    got = substrings.longest_repeats(docs(spark, rows), 50).collect()
    assert {r.doc_id: r.length for r in got} == {1: 400, 2: 400, 3: 100, 4: 0, 5: 0, 6: 0}
    only = {r.doc_id: r.length for r in substrings.longest_repeats(docs(spark, rows[:2] + rows[3:4]), 50).collect()}
    assert only == {1: 400, 2: 400, 4: 0}
    long = " ".join(f"w{i}" for i in range(1 << 17))
    deep = {r.doc_id: r.length for r in substrings.longest_repeats(docs(spark, [(1, long + " end"), (2, long)]), 2).collect()}
    assert deep == {1: 1 << 17, 2: 1 << 17}


def test_training_reads_all_of_long_texts(spark, monkeypatch):
    rows = [(i, f"{i} " + "filler words here " * 2000 + "the end") for i in range(40)]
    labels = spark.createDataFrame([(i, i % 2) for i in range(40)], "doc_id long, quality int")
    monkeypatch.setattr(quality.ByteNet, "fit", lambda self, parts, y: parts)
    parts = quality.train(docs(spark, rows), labels)
    assert len(parts) > 2
    texts = {x[:, : quality.HALF].tobytes().rstrip(b"\0").decode() for x in parts}
    assert texts <= {t for _, t in rows} and len(texts) == len(parts)


def test_resharding_in_place_grows_and_shrinks(spark, tmp_path):
    path = str(tmp_path / "some shards")
    texts = {i: "w" * (50 + i % 7) for i in range(200)}
    sharding.rewrite(sharding.reshard(docs(spark, list(texts.items())), 4, carry=True), path)

    def state():
        rows = spark.read.parquet(path).collect()
        assert sorted((r.doc_id, r.text) for r in rows) == sorted(texts.items())
        slots = {s: sorted(r.slot for r in rows if r.shard == s) for s in {r.shard for r in rows}}
        assert all(v == list(range(len(v))) for v in slots.values())
        return {p.name: {f.name for f in p.glob("*.parquet")} for p in (tmp_path / "some shards").glob("shard=*")}

    state()
    for shards in (6, 3):
        sharding.reshard_in_place(spark, path, shards)
        assert set(state()) == {f"shard={i}" for i in range(shards)}
    was = state()
    size = lambda s: sum(len(r.text) + 1 for r in spark.read.parquet(path).where(f"shard = {s}").collect())
    a, b, c = size(0), size(1), size(2)
    assert sharding.reshard_in_place(spark, path, 3, capacities=[a, b + c // 2, c - c // 2]) == {1, 2}
    assert state()["shard=0"] == was["shard=0"] and state()["shard=2"] != was["shard=2"]
    assert sharding.reshard_in_place(spark, path, 2, capacities=[a, b + c]) == {1, 2} and set(state()) == {"shard=0", "shard=1"}
