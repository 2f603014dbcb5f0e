"""MinHash near-dedup with tensored banding and confirmation on full shingle sets.

Two small collections of partial keys are hashed from each set: LEFT keys of LEFT_ROWS minhashes and RIGHT keys of
RIGHT_ROWS. Every pair of a left and a right key is the key of one table, so LEFT * RIGHT tables need about the square root of
the minhashes that as many independent tables would. At similarity s a pair of sets is missed only if all its left or all its
right keys differ: (1 - s**LEFT_ROWS)**LEFT + (1 - s**RIGHT_ROWS)**RIGHT, under 1e-4 at 0.8 and under 1e-6 at 0.87.

Equal sets are one class from the start. Buckets are summed up, never gathered: a bucket's smallest id is its head, and each
member is held against the heads of its buckets. Members that still share a bucket with a plausible one of another component
are open; in buckets of more than BUCKET_TEST members all are, so no bucket is paired with itself. Among the open documents the
pairs that can reach the threshold are formed by the exact prefix and position bounds of set similarity joins. Sizes and four
bits of each minhash sort out pairs that cannot reach the threshold. The texts are read three times at most: for the sketches,
for the sets of documents in head pairs, and for the sets of open documents.

A document without words or text has an empty set and is linked with nothing. Rows with the same id are one document whose links
are those of all its rows; n_shingles is the row's own. Rows with a null id are linked with nothing: component_id is
null, and they are kept.
"""

from __future__ import annotations

import numpy as np
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .components import components
from .idfilter import KeyBitmap
from .textmap import id_text, keep, map_rows, release
from .wordhash import WordHashes, mix, shingles

LEFT, LEFT_ROWS, RIGHT, RIGHT_ROWS = 10, 2, 14, 3
#: Of the minhashes, four bits of each, so many must agree; at similarity 0.8 fewer agree for one pair in about 50,000.
MIN_AGREE = 37
SHINGLE, SIMILARITY = 5, 80
#: Members of a bucket up to which each is tested against the others before it counts as open; in larger ones all are open.
BUCKET_TEST = 64
HASHES = LEFT * LEFT_ROWS + RIGHT * RIGHT_ROWS

_g = np.random.default_rng(20240229)
_A = _g.integers(1, 1 << 63, HASHES, dtype=np.uint64) * np.uint64(2) + np.uint64(1)
_B = _g.integers(0, 1 << 63, HASHES, dtype=np.uint64) * np.uint64(2)


def words(text: str | None) -> list[bytes]:
    """A-Z lower-cased, cut at ASCII white space."""
    return text.encode().lower().split() if text else []


def minhashes(sets: list[np.ndarray]) -> np.ndarray:
    """HASHES x sets; every set has a member."""
    flat = np.concatenate(sets)
    starts = np.concatenate([[0], np.cumsum([len(s) for s in sets])[:-1]]).astype(np.int64)
    out = np.empty((HASHES, len(sets)), np.uint64)
    for k in range(HASHES):
        x = flat * _A[k] + _B[k]
        x ^= x >> np.uint64(32)
        out[k] = np.minimum.reduceat(x, starts)
    return out


def partial_keys(mh: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Left keys (sets x LEFT), right keys (sets x RIGHT), and four bits of each minhash, 16 minhashes to a number."""

    def fold(rows: np.ndarray, each: int) -> np.ndarray:
        out = np.zeros((len(rows) // each, rows.shape[1]), np.uint64)
        for j in range(each):
            out = mix(out * np.uint64(3) + rows[j::each] + np.uint64(j + 1))
        return out.T

    bits = np.zeros((mh.shape[1], -(-HASHES // 16)), np.uint64)
    for k in range(HASHES):
        bits[:, k // 16] |= ((mh[k] >> np.uint64(17)) & np.uint64(15)) << np.uint64(k % 16 * 4)
    n = LEFT * LEFT_ROWS
    return fold(mh[:n], LEFT_ROWS), fold(mh[n:], RIGHT_ROWS), bits


def sketches(docs: DataFrame, size: int) -> DataFrame:
    """doc_id, n_shingles, set_a, set_b (128 bits of the set), bits, left, right; no keys for an empty set."""
    import xxhash

    def make():
        known = WordHashes()

        def work(ids, texts):
            sets = [shingles(known.of(words(t)), size) for t in texts]
            full = [k for k, s in enumerate(sets) if len(s)]
            out = {"doc_id": ids, "n_shingles": [len(s) for s in sets], "set_a": [0] * len(ids), "set_b": [0] * len(ids), "bits": [None] * len(ids), "left": [None] * len(ids), "right": [None] * len(ids)}
            if full:
                left, right, bits = partial_keys(minhashes([sets[k] for k in full]))
                left, right, bits = left.view(np.int64) if left.flags.c_contiguous else np.ascontiguousarray(left).view(np.int64), np.ascontiguousarray(right).view(np.int64), np.ascontiguousarray(bits).view(np.int64)
                for j, k in enumerate(full):
                    d = xxhash.xxh3_128_intdigest(sets[k].tobytes())
                    out["set_a"][k], out["set_b"][k] = (d >> 65), d & ((1 << 63) - 1)
                    out["bits"][k], out["left"][k], out["right"][k] = bits[j], left[j], right[j]
            return out

        return work

    return map_rows(docs, make, "doc_id long, n_shingles long, set_a long, set_b long, bits array<long>, left array<long>, right array<long>")


def shingle_sets(docs: DataFrame, wanted: DataFrame, size: int) -> DataFrame:
    """rep, h (128 bits of the set), shingles (sorted hashes) of the documents in wanted(rep, ...), with its other columns."""
    import xxhash

    bitmap = KeyBitmap(wanted, "rep")

    def make():
        known = WordHashes()

        def work(ids, texts):
            sets = [shingles(known.of(words(t)), size) for t in texts]
            return {"doc_id": ids, "h": [xxhash.xxh3_128_digest(s.tobytes()) for s in sets], "shingles": [s.view(np.int64) for s in sets]}

        return work

    sets = map_rows(docs, make, "doc_id long, h binary, shingles array<long>", only=(bitmap, "doc_id", True))
    sets = sets.groupBy("doc_id", "h").agg(F.first("shingles").alias("shingles"))  # repeated rows
    kept = keep(sets.join(wanted, sets.doc_id == wanted.rep).drop("doc_id"))
    bitmap.free()
    return kept


def confirm(pairs: DataFrame, sets: DataFrame, similarity: int) -> DataFrame:
    """x, y of the pairs (a, b, x, y) whose full sets reach the similarity: 100 * intersection >= similarity * union."""
    both = pairs.join(sets.select(F.col("rep").alias("b"), F.col("shingles").alias("sb")), "b").join(sets.select(F.col("rep").alias("a"), F.col("shingles").alias("sa")), "a")

    def make():
        def work(x, y, sa, sb):
            good = []
            for k, (p, q) in enumerate(zip(sa, sb)):
                inter = len(np.intersect1d(p, q, assume_unique=True))
                good.append(100 * inter >= similarity * (len(p) + len(q) - inter))
            return {"x": [i for i, g in zip(x, good) if g], "y": [i for i, g in zip(y, good) if g]}

        return work

    return map_rows(both.select("x", "y", "sa", "sb"), make, "x long, y long", whole=True)


def plausible(n1: Column, n2: Column, bits1: Column, bits2: Column, similarity: int) -> Column:
    """Size bound (exact) and agreement of minhash bits."""
    other = F.lit(0)
    for k in range(-(-HASHES // 16)):
        x = bits1[k].bitwiseXOR(bits2[k])
        x = x.bitwiseOR(F.shiftrightunsigned(x, 1))
        x = x.bitwiseOR(F.shiftrightunsigned(x, 2))
        other = other + F.bit_count(x.bitwiseAND(F.lit(0x1111111111111111)))
    return (F.least(n1, n2) * 100 >= F.greatest(n1, n2) * similarity) & (other <= HASHES - MIN_AGREE)


def prefix_pairs(sets: DataFrame, similarity: int) -> DataFrame:
    """Pairs (a, b, x, y) of sets(rep, c, h, shingles) in different components x, y that can still reach the similarity.

    Each set is put in one common order, rarest shingle first. Two sets that reach the similarity share a shingle among the
    first few of both, and at the first one that they share enough of both must be left. Pairs that fail this cannot link,
    whatever their number, and are never formed.
    """
    rows = sets.select("rep", "c", "h", F.size("shingles").alias("n"), F.explode("shingles").alias("s"))
    common = rows.groupBy("s").agg(F.count("*").alias("df")).where("df > 1")
    order = Window.partitionBy("rep", "h").orderBy(F.coalesce("df", F.lit(1)), "s")
    first = rows.join(common, "s", "left").withColumn("at", F.row_number().over(order))
    as_long = F.col("n") - F.ceil(F.col("n") * similarity / 100) + 1
    as_short = F.col("n") - F.ceil(F.col("n") * (2 * similarity) / (100 + similarity)) + 1
    first = keep(first.where((F.col("at") <= as_long) & F.col("df").isNotNull()).withColumn("short", F.col("at") <= as_short))
    x = first.where("short").select("s", F.col("rep").alias("x"), F.col("c").alias("cx"), F.col("n").alias("nx"), F.col("at").alias("ax"))
    y = first.select("s", F.col("rep").alias("y"), F.col("c").alias("cy"), F.col("n").alias("ny"), F.col("at").alias("ay"))
    smaller = (F.col("nx") < F.col("ny")) | ((F.col("nx") == F.col("ny")) & (F.col("x") < F.col("y")))
    enough = (1 + F.least(F.col("nx") - F.col("ax"), F.col("ny") - F.col("ay"))) * (100 + similarity) >= similarity * (F.col("nx") + F.col("ny"))
    pairs = x.join(y, "s").where(smaller & (F.col("cx") != F.col("cy")) & (F.col("nx") * 100 >= F.col("ny") * similarity) & enough)
    return pairs.select(F.col("x").alias("a"), F.col("y").alias("b"), F.col("cx").alias("x"), F.col("cy").alias("y")).distinct()


def link(docs: DataFrame, size: int = SHINGLE, similarity: int = SIMILARITY, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, n_shingles, class_id (smallest id with the same set), component_id, kept."""
    texts = id_text(docs, id_col, text_col)
    rows = keep(sketches(texts, size))
    own = rows.where("n_shingles > 0 and doc_id is not null")
    # equal sets have equal sketches, so any of them will do
    reps = keep(own.groupBy("set_a", "set_b").agg(F.min("doc_id").alias("rep"), *[F.first(c).alias(c) for c in ("n_shingles", "bits", "left", "right")]).withColumnRenamed("n_shingles", "n"))
    rows = rows.select("doc_id", "n_shingles", "set_a", "set_b").join(reps.select("set_a", "set_b", F.col("rep").alias("class_id")), ["set_a", "set_b"], "left")
    rows = keep(rows.select("doc_id", "n_shingles", F.when((F.col("n_shingles") > 0) & F.col("doc_id").isNotNull(), F.col("class_id")).otherwise(F.col("doc_id")).alias("class_id")))
    keys = reps.select("rep", F.posexplode("left").alias("i", "l"), "right").select("rep", "i", "l", F.posexplode("right").alias("j", "r")).select(F.xxhash64("i", "l", "j", "r").alias("key"), "rep")
    heads = keys.groupBy("key").agg(F.min("rep").alias("head"), F.max("rep").alias("last")).where("head <> last")
    shared = keep(keys.join(heads.select("key", "head"), "key"))
    release(docs.sparkSession)

    facts = reps.select("rep", "n", "bits")
    fact = lambda c: facts.select(F.col("rep").alias(c), F.col("n").alias(f"n_{c}"), F.col("bits").alias(f"bits_{c}"))
    star = shared.where("head <> rep").select(F.col("head").alias("a"), F.col("rep").alias("b")).distinct()
    star = star.join(fact("a"), "a").join(fact("b"), "b").where(plausible(F.col("n_a"), F.col("n_b"), F.col("bits_a"), F.col("bits_b"), similarity))
    tried = keep(star.select("a", "b").distinct())
    sets = shingle_sets(texts, tried.select(F.explode(F.array("a", "b")).alias("rep")).distinct(), size)
    found = confirm(tried.select("a", "b", F.col("a").alias("x"), F.col("b").alias("y")), sets, similarity)
    # an id with rows in several classes joins them
    several = rows.where("n_shingles > 0 and doc_id is not null").groupBy("doc_id").agg(F.min("class_id").alias("x"), F.max("class_id").alias("last")).where("x <> last")
    several = rows.join(several, "doc_id").select("x", F.col("class_id").alias("y"))
    labels = components(found.unionByName(several), "x", "y")
    release(docs.sparkSession)

    # what is left: documents that share a bucket with a plausible one of another component
    facts = facts.join(labels.select(F.col("node").alias("rep"), "component"), "rep", "left").select("rep", "n", "bits", F.coalesce("component", "rep").alias("c"))
    here = shared.select("key", "rep").join(facts, "rep")
    mixed = here.groupBy("key").agg(F.min("c").alias("c0"), F.max("c").alias("c1"), F.count("*").alias("members")).where("c0 <> c1").select("key", "members")
    here = keep(here.join(mixed, "key"))
    small = here.where(F.col("members") <= BUCKET_TEST)
    other = small.select(F.col("key").alias("key2"), F.col("c").alias("c2"), F.col("n").alias("n2"), F.col("bits").alias("bits2"))
    tested = small.join(other, (F.col("key") == F.col("key2")) & (F.col("c") != F.col("c2")) & plausible(F.col("n"), F.col("n2"), F.col("bits"), F.col("bits2"), similarity), "left_semi")
    open_ = keep(tested.unionByName(here.where(F.col("members") > BUCKET_TEST)).select("rep", "c").distinct())
    if not open_.isEmpty():
        sets = shingle_sets(texts, open_, size)
        pairs = prefix_pairs(sets, similarity)
        pairs = keep(pairs.join(tried.unionByName(tried.select(F.col("b").alias("a"), F.col("a").alias("b"))), ["a", "b"], "left_anti"))
        joined = components(confirm(pairs, sets, similarity), "x", "y")
        labels = facts.select(F.col("rep").alias("node"), "c").distinct().join(joined.select(F.col("node").alias("c"), "component"), "c", "left").select("node", F.coalesce("component", "c").alias("component"))
        release(docs.sparkSession)
    out = rows.join(labels.select(F.col("node").alias("class_id"), "component"), "class_id", "left").select("doc_id", "n_shingles", "class_id", F.coalesce("component", "class_id").alias("component_id"))
    return out.withColumn("kept", F.coalesce(F.col("doc_id") == F.col("component_id"), F.lit(True)))


def drop_near_copies(docs: DataFrame, size: int = SHINGLE, similarity: int = SIMILARITY, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """The rows of docs, all columns, without those linked to a document with a smaller id."""
    gone = keep(link(docs, size, similarity, id_col, text_col).where("not kept").select(F.col("doc_id").alias("__gone")).distinct())
    return docs.join(gone, docs[id_col] == gone["__gone"], "left_anti")
