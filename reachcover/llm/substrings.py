"""Removal of repeated passages by level-wise doubling.

Level one looks at runs of half the window length. Of the runs that start in any window only the one with the smallest hash
is an anchor, so equal windows have equal anchors and about one run in thirteen is shuffled. Anchors that occur in one
document only end there. The windows around the others are hashed to 128 bits and grouped in turn; windows that repeat can be
extended to twice their length again, until no candidate survives (`longest_repeats`).

A word of a document goes if a window of `window` words covers it whose words also start in a document with a smaller
id. Documents whose words are all the same as those of a smaller id are settled as a group beforehand.

Null and empty texts have no words. A row with a null id loses nothing and takes nothing. Rows with the same id and text
get the same result, each its own row; rows with the same id and other texts are judged by themselves.
"""

from __future__ import annotations

import hashlib

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .idfilter import KeyBitmap
from .textmap import id_text, keep, map_rows
from .wordhash import WordHashes, runs

WINDOW = 50


def split(text: str | None) -> list[bytes]:
    return text.encode().split() if text else []


def keyed(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    return id_text(docs, id_col, text_col).select(F.xxhash64("doc_id", "text").alias("rk"), "doc_id", "text")


def winnow(h: np.ndarray, span: int) -> np.ndarray:
    """Places of the smallest hash in each stretch of `span`, the leftmost at a tie."""
    if len(h) < span:
        return np.zeros(0, np.int64)
    view = np.lib.stride_tricks.sliding_window_view(h, span)
    return np.unique(view.argmin(1) + np.arange(len(view)))


def anchors(rows: DataFrame, window: int) -> DataFrame:
    """rk, doc_id, n_words, whole (128 bits of the words), anchors array<long>, places array<int> for texts of a window or more."""
    import xxhash

    half = (window + 1) // 2

    def make():
        known = WordHashes()

        def work(rks, ids, texts):
            out = {k: [] for k in ("rk", "doc_id", "n_words", "whole", "anchors", "places")}
            for rk, i, t in zip(rks, ids, texts):
                words = split(t)
                if len(words) < window:
                    continue
                h = known.of(words)
                r = runs(h, half)
                at = winnow(r, window - half + 1)
                for k, v in zip(out, (rk, i, len(words), xxhash.xxh3_128_digest(b" ".join(words)), r[at].view(np.int64), at.astype(np.int32))):
                    out[k].append(v)
            return out

        return work

    return map_rows(rows.where("doc_id is not null"), make, "rk long, doc_id long, n_words long, whole binary, anchors array<long>, places array<int>")


def windows(rows: DataFrame, candidates: DataFrame, length: int, around: int = 0) -> DataFrame:
    """doc_id, rk, start, h, g (128 bits) of the runs of `length` words that start at candidate places or up to `around` words before;
    candidates(rk, doc_id, places)."""
    texts = KeyBitmap(candidates, "rk").only(rows, "rk").join(candidates, ["rk", "doc_id"]).select("rk", "doc_id", "places", "text")

    def make():
        known, other = WordHashes(), WordHashes(1)

        def work(rks, ids, places, texts):
            out = {k: [] for k in ("doc_id", "rk", "start", "h", "g")}
            for rk, i, p, t in zip(rks, ids, places, texts):
                words = split(t)
                r, s = runs(known.of(words), length), runs(other.of(words), length)
                mark = np.zeros(len(r) + 1, np.int32)
                p = np.asarray(p, np.int64)
                np.add.at(mark, np.clip(p - around, 0, len(r)), 1)
                np.add.at(mark, np.clip(p + 1, 0, len(r)), -1)
                at = np.flatnonzero(np.cumsum(mark)[:-1] > 0)
                for k, v in zip(out, (np.full(len(at), i), np.full(len(at), rk), at, r[at].view(np.int64), s[at].view(np.int64))):
                    out[k].append(v)
            return {k: np.concatenate(v) if v else [] for k, v in out.items()}

        return work

    return map_rows(texts, make, "doc_id long, rk long, start int, h long, g long")


def repeated(runs_: DataFrame, *keys: str) -> DataFrame:
    """keys, first: runs that occur in two documents or more, and the smallest id; summed up before the shuffle, and kept, so
    that a join with it is dealt anew and Spark can split the rows of a hot run."""
    return keep(runs_.groupBy(*keys).agg(F.min("doc_id").alias("first"), F.max("doc_id").alias("last")).where("first < last").drop("last"))


class Repeats:
    """What a table's repeated windows are: `rows`, `copies` (rk of whole copies) and `hits` (rk, places, of windows met before)."""

    def __init__(self, docs: DataFrame, window: int = WINDOW, id_col: str = "doc_id", text_col: str = "text"):
        self.window, self.rows = window, keyed(docs, id_col, text_col)
        half = (window + 1) // 2
        self.marked = marked = keep(anchors(self.rows, window))
        firsts = marked.groupBy("whole", "n_words").agg(F.min("doc_id").alias("first"))
        light = marked.select("rk", "doc_id", "n_words", "whole").join(keep(firsts), ["whole", "n_words"])
        self.copies = keep(light.where("doc_id > first").select("rk", "doc_id").distinct())
        each = marked.join(self.copies, ["rk", "doc_id"], "left_anti").dropDuplicates(["rk", "doc_id"]).select("doc_id", "rk", F.explode(F.arrays_zip("anchors", "places")).alias("x")).select("doc_id", "rk", F.col("x.anchors").alias("h"), F.col("x.places").alias("place"))
        alive = keep(each.join(repeated(each, "h"), "h").groupBy("rk", "doc_id").agg(F.collect_list("place").alias("places")))
        self.full = windows(self.rows, alive, window, window - half)
        self.first = repeated(self.full, "h", "g")

    def hits(self) -> DataFrame:
        """rk, doc_id, places of the windows that also start in a document with a smaller id."""
        return self.full.join(self.first, ["h", "g"]).where("doc_id > first").groupBy("rk", "doc_id").agg(F.collect_set("start").alias("places"))

    def removals(self) -> DataFrame:
        """rk, doc_id, places; no places: the whole text is a copy."""
        return keep(self.hits().unionByName(self.copies.select("rk", "doc_id", F.lit(None).cast("array<int>").alias("places"))))


def cover(n: int, places: list[int] | None, window: int) -> np.ndarray:
    """Which of n words the windows cover; None covers all."""
    if places is None:
        return np.ones(n, bool)
    mark = np.zeros(n + 1, np.int32)
    p = np.asarray(places, np.int64)
    np.add.at(mark, p, 1)
    np.add.at(mark, p + window, -1)
    return np.cumsum(mark)[:-1] > 0


def remove(docs: DataFrame, window: int = WINDOW, with_text: bool = False, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, n_words, n_removed, kept_sha256 (and kept, the words that stay joined by one space), one row per input row."""
    found = Repeats(docs, window, id_col, text_col)
    cuts = found.removals()
    bitmap = KeyBitmap(cuts, "rk")
    out = "doc_id long, n_words long, n_removed long, kept_sha256 string" + ", kept string" * with_text

    def make():
        def work(ids, cut, places, texts):
            got = {k: [] for k in ("doc_id", "n_words", "n_removed", "kept_sha256", "kept")}
            for i, c, p, t in zip(ids, cut, places, texts):
                words = split(t)
                gone = cover(len(words), p, window) if c else np.zeros(len(words), bool)
                kept = b" ".join(w for w, g in zip(words, gone) if not g) if c else b" ".join(words)
                for k, v in zip(got, (i, len(words), int(gone.sum()), hashlib.sha256(kept).hexdigest(), kept.decode() if with_text else "")):
                    got[k].append(v)
            return got

        return work

    none = F.lit(None).cast("array<int>")
    rest = found.rows.select("doc_id", F.lit(False).alias("cut"), none.alias("places"), "text", F.col("rk").alias("__rk"))
    some = bitmap.only(found.rows, "rk").join(cuts.withColumn("cut", F.lit(True)), ["rk", "doc_id"], "left").select("doc_id", F.coalesce("cut", F.lit(False)).alias("cut"), "places", "text")
    return map_rows(rest, make, out, only=(bitmap, "__rk", False)).unionByName(map_rows(some, make, out))


def longest_repeats(docs: DataFrame, window: int = WINDOW, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, rk, length of each text: the longest level (window times a power of two) at which a run of it repeats in another document, else 0.

    Texts with the same words as another document's repeat at the highest level that they are long enough for.
    """
    found = Repeats(docs, window, id_col, text_col)
    groups = found.marked.groupBy("whole", "n_words").agg(F.min("doc_id").alias("a"), F.max("doc_id").alias("b")).where("a < b").select("whole", "n_words")
    top = F.expr(f"shiftleft({window}L, length(bin(n_words div {window})) - 1)")
    out = found.rows.select("doc_id", "rk", F.lit(0).cast("long").alias("length")).unionByName(found.marked.join(groups, ["whole", "n_words"]).select("doc_id", "rk", top.alias("length")))
    length, alive = window, found.full.join(found.first, ["h", "g"]).groupBy("doc_id", "rk").agg(F.collect_set("start").alias("places"))
    while not (alive := keep(alive)).isEmpty():
        out = out.unionByName(alive.select("doc_id", "rk", F.lit(length).cast("long").alias("length")))
        length *= 2
        longer = windows(found.rows, alive.select("rk", "doc_id", "places"), length)
        alive = longer.join(repeated(longer, "h", "g"), ["h", "g"]).groupBy("doc_id", "rk").agg(F.collect_set("start").alias("places"))
    return out.groupBy("doc_id", "rk").agg(F.max("length").alias("length"))
