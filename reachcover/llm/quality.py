"""Quality by a byte-level convolutional network in numpy.

Bytes are embedded, filters of WIDTH bytes start at every STRIDE-th byte of the whole text, so each byte is seen by
WIDTH / STRIDE windows of a filter, and each filter's largest answer is taken over chunks of
2 * HALF bytes that overlap by HALF. A small layer turns a chunk's answers into hidden features; their largest values over
all chunks are combined into one probability. Training reads a bounded sample of labelled rows (MAX_TRAIN, held-out rows
never), scoring all rows; both read every byte of a text.

Null and empty texts are one chunk of zero bytes. Without labels, or with one class only, the score is the share of
label 1 (0.5 if there are none). One row per input row.
"""

from __future__ import annotations

import zlib

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .textmap import id_text, map_rows, within_bytes

MAX_TRAIN = 4000
EMBED, WIDTH, STRIDE, FILTERS, HIDDEN, HALF = 6, 8, 2, 32, 16, 192
EPOCHS, MIN_STEPS, BATCH, RATE, SEED = 6, 600, 32, 4e-3, 11
CUT = 0.3
#: Half chunks that are embedded at once.
HALVES_AT_ONCE = 256


def held_out(id_col: str = "doc_id"):
    return F.coalesce(F.crc32(F.col(id_col).cast("string")) % 5 == 0, F.lit(False))


def cut_halves(raw: bytes) -> np.ndarray:
    """halves x (HALF + WIDTH) bytes: each half chunk with the bytes that its last windows reach into; at least two halves."""
    n = max(2, -(-len(raw) // HALF))
    flat = np.zeros(n * HALF + WIDTH, np.uint8)
    flat[: len(raw)] = np.frombuffer(raw, np.uint8)
    return np.lib.stride_tricks.sliding_window_view(flat, HALF + WIDTH)[::HALF]


class ByteNet:
    def __init__(self, seed: int = SEED):
        g = np.random.default_rng(seed)
        f32 = lambda *s, scale: (g.standard_normal(s) * scale).astype(np.float32)
        self.p = {
            "E": f32(256, EMBED, scale=0.5),
            "W": f32(WIDTH * EMBED, FILTERS, scale=0.2),
            "b": np.zeros(FILTERS, np.float32),
            "U": f32(FILTERS, HIDDEN, scale=0.25),
            "c": np.zeros(HIDDEN, np.float32),
            "v": f32(HIDDEN, scale=0.3),
            "d": np.zeros(1, np.float32),
        }

    def windows(self, halves: np.ndarray) -> np.ndarray:
        """halves x positions x WIDTH bytes."""
        return np.lib.stride_tricks.sliding_window_view(halves, WIDTH, axis=1)[:, :HALF:STRIDE]

    def answers(self, halves: np.ndarray, where: bool = False):
        """Largest answer of each filter in each half chunk, and with `where` its position."""
        n, out, at = len(halves), np.empty((len(halves), FILTERS), np.float32), []
        for lo in range(0, n, HALVES_AT_ONCE):
            emb = self.p["E"][halves[lo : lo + HALVES_AT_ONCE]]
            k, length = emb.shape[0], emb.shape[1]
            s = emb.strides
            view = np.lib.stride_tricks.as_strided(emb, (k, HALF // STRIDE, WIDTH * EMBED), (s[0], STRIDE * s[1], s[2]))
            r = (view.reshape(-1, WIDTH * EMBED) @ self.p["W"]).reshape(k, HALF // STRIDE, FILTERS)
            if where:
                a = r.argmax(1)
                at.append(a)
                out[lo : lo + k] = np.take_along_axis(r, a[:, None], 1)[:, 0]
            else:
                r.max(1, out=out[lo : lo + k])
        return (out + self.p["b"], np.concatenate(at)) if where else out + self.p["b"]

    def logits(self, halves: np.ndarray, starts: np.ndarray) -> np.ndarray:
        """starts: first half of each text, ascending."""
        a = self.answers(halves)
        chunk = np.maximum(a[:-1], a[1:])
        hid = np.maximum(np.maximum(chunk, 0) @ self.p["U"] + self.p["c"], 0)
        ends = np.append(starts[1:], len(halves))
        hid[ends[:-1] - 1] = 0  # chunks that would join two texts
        return np.maximum.reduceat(hid, starts) @ self.p["v"] + self.p["d"][0]

    def scores(self, texts: list[str | None]) -> np.ndarray:
        parts = [cut_halves((t or "").encode()) for t in texts]
        starts = np.concatenate([[0], np.cumsum([len(p) for p in parts])[:-1]]).astype(np.int64)
        z = self.logits(np.concatenate(parts), starts)
        return 1 / (1 + np.exp(-np.clip(z.astype(np.float64), -30, 30)))

    def gradients(self, parts: list[np.ndarray], y: np.ndarray) -> dict[str, np.ndarray]:
        p = self.p
        halves = np.concatenate(parts)
        sizes = np.array([len(x) for x in parts])
        starts = np.concatenate([[0], np.cumsum(sizes)[:-1]])
        a, where = self.answers(halves, True)
        left = a[:-1] >= a[1:]
        chunk = np.maximum(a[:-1], a[1:])
        h = np.maximum(chunk, 0)
        pre = h @ p["U"] + p["c"]
        hid = np.maximum(pre, 0)
        hid[starts[1:] - 1] = 0
        n = len(parts)
        top = np.empty((n, HIDDEN), np.int64)
        doc = np.empty((n, HIDDEN), np.float32)
        for i in range(n):  # the last half of a text starts no chunk of its own
            own = hid[starts[i] : starts[i] + max(1, sizes[i] - 1)]
            k = own.argmax(0)
            top[i], doc[i] = starts[i] + k, own[k, np.arange(HIDDEN)]
        z = doc @ p["v"] + p["d"][0]
        e = ((1 / (1 + np.exp(-np.clip(z, -30, 30))) - y) / n).astype(np.float32)
        g = {"v": doc.T @ e, "d": np.array([e.sum()], np.float32)}
        dhid = np.zeros_like(hid)
        cols = np.broadcast_to(np.arange(HIDDEN), top.shape)
        np.add.at(dhid, (top, cols), e[:, None] * p["v"] * (doc > 0))
        used = np.flatnonzero(dhid.any(1))
        dpre = dhid[used]
        g["U"], g["c"] = h[used].T @ dpre, dpre.sum(0)
        dchunk = (dpre @ p["U"].T) * (chunk[used] > 0)
        which = used[:, None] + ~left[used]
        g["b"] = dchunk.sum(0)
        f = np.broadcast_to(np.arange(FILTERS), which.shape)
        pos = where[which, f] * STRIDE
        seen = halves[which[..., None], pos[..., None] + np.arange(WIDTH)]  # used x FILTERS x WIDTH bytes
        x = p["E"][seen].reshape(len(used), FILTERS, WIDTH * EMBED)
        g["W"] = np.einsum("uf,ufk->kf", dchunk, x)
        dx = dchunk[..., None] * p["W"].T[None]
        g["E"] = np.zeros_like(p["E"])
        np.add.at(g["E"], seen.reshape(-1), dx.reshape(-1, EMBED))
        return g

    def fit(self, parts: list[np.ndarray], y: np.ndarray, epochs: int = EPOCHS, seed: int = SEED) -> ByteNet:
        g, m, s, t = np.random.default_rng(seed), {}, {}, 0
        epochs = max(epochs, -(-MIN_STEPS * BATCH // len(y)))
        steps = epochs * -(-len(y) // BATCH)
        for _ in range(epochs):
            order = g.permutation(len(y))
            for lo in range(0, len(y), BATCH):
                own = order[lo : lo + BATCH]
                t += 1
                rate = RATE * min(1.0, 2 * (1 - t / (steps + 1)))
                for k, d in self.gradients([parts[i] for i in own], y[own]).items():
                    m[k] = 0.9 * m.get(k, 0) + 0.1 * d
                    s[k] = 0.999 * s.get(k, 0) + 0.001 * d * d
                    self.p[k] = (self.p[k] - rate * (m[k] / (1 - 0.9**t)) / (np.sqrt(s[k] / (1 - 0.999**t)) + 1e-8)).astype(np.float32)
        return self


def sample(docs: DataFrame, labels: DataFrame, rows: int = MAX_TRAIN, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """__id, __text, __y of a bounded sample of labelled rows without the held-out ones; half of each class where there are so many."""
    marks = labels.select(F.col("doc_id").alias("__id"), F.col("quality").alias("__y")).where("__id is not null and __y is not null").where(~held_out("__id"))
    marks = marks.groupBy("__id").agg(F.max("__y").alias("__y"))
    order = [F.xxhash64(F.lit("quality sample"), "__id"), F.col("__id")]
    some = marks.where("__y = 1").orderBy(*order).limit(rows * 3 // 5).unionByName(marks.where("__y <> 1").orderBy(*order).limit(rows * 2 // 5))
    return docs.select(F.col(id_col).alias("__id"), F.col(text_col).alias("__text")).join(F.broadcast(some), "__id")  # at most `rows` labels are sent


def train(docs: DataFrame, labels: DataFrame, rows: int = MAX_TRAIN, id_col: str = "doc_id", text_col: str = "text") -> ByteNet | float:
    """A trained network, or the constant score where the labels have one class or none."""
    got = sorted(within_bytes(sample(docs, labels, rows, id_col, text_col)).collect(), key=lambda r: (zlib.crc32(str(r["__id"]).encode()), r["__id"], r["__text"] or ""))
    y = np.array([r["__y"] == 1 for r in got], np.float32)
    if not len(y) or y.min() == y.max():
        return float(y.mean()) if len(y) else 0.5
    return ByteNet().fit([cut_halves((r["__text"] or "").encode()) for r in got], y)


def score(docs: DataFrame, labels: DataFrame, cut: float = CUT, rows: int = MAX_TRAIN, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, held_out, score, predicted, one row per input row."""
    shared = docs.sparkSession.sparkContext.broadcast(train(docs, labels, rows, id_col, text_col))

    def make():
        net = shared.value

        def work(ids, out, texts):
            s = np.full(len(texts), net) if isinstance(net, float) else net.scores(texts)
            return {"doc_id": ids, "held_out": out, "score": s, "predicted": (s >= cut).astype(np.int32)}

        return work

    rows_in = id_text(docs, id_col, text_col).select("doc_id", held_out().alias("held_out"), "text")
    return map_rows(rows_in, make, "doc_id long, held_out boolean, score double, predicted int")
