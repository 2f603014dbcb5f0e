"""Toxicity by classifier chains: categories in a fixed order, each a linear model that also reads the probabilities before it.

Categories come from the labels: toxic in language L for the commonest languages, then toxic at all. Features are words
and word beginnings; a feature's value is the number of different words of the text that have it, so a text's margin is
the sum over its different words and each worker looks every word up once. The probabilities that later models learn
from are out of fold, so they are as unsure in training as on new texts. Training reads a bounded sample of labelled
rows (MAX_POSITIVE and MAX_NEGATIVE); scoring reads every whole text.

Null and empty texts have no words and get the prior. Without labels, or with one class only, nothing is toxic.
One row per input row; rows with a null id are scored too.
"""

from __future__ import annotations

import re
from array import array
from sys import intern
from zlib import crc32

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .textmap import id_text, map_rows, slices, small_batches, within_bytes

MAX_POSITIVE, MAX_NEGATIVE = 1600, 2400
LANGUAGES, FOLDS, THRESHOLD = 6, 3, 0.5
#: Features that a model may keep, and the likelihood ratio statistic and number of toxic texts that a feature needs.
MAX_FEATURES, MIN_GAIN, MIN_ROWS = 1024, 18.0, 4
CACHE_WORDS = 150_000
#: Entries of the training table that are counted at once.
ENTRIES = 1 << 18

words = re.compile(r"\w+").findall


def features(word: str) -> list[str]:
    """The word, and its beginnings of 3 to 6 letters."""
    return [word, *(f"{word[:n]}*" for n in range(3, 7) if len(word) > n)]


def fit_logistic(rows: np.ndarray, cols: np.ndarray, vals: np.ndarray, dense: np.ndarray, y: np.ndarray, n_cols: int, steps: int = 300, l2: float = 1e-5) -> tuple[np.ndarray, np.ndarray, float]:
    """Logistic regression on sparse triples and dense columns by adaptive full-batch steps; gives weights and bias."""
    n = len(y)
    w, v, b = np.zeros(n_cols), np.zeros(dense.shape[1]), np.log((y.sum() + 0.5) / (n - y.sum() + 0.5))
    gw, gv, gb = np.full(n_cols, 1e-8), np.full(dense.shape[1], 1e-8), 1e-8
    for _ in range(steps):
        z = np.bincount(rows, weights=w[cols] * vals, minlength=n) + dense @ v + b
        e = (1 / (1 + np.exp(-np.clip(z, -30, 30))) - y) / n
        dw = np.bincount(cols, weights=e[rows] * vals, minlength=n_cols) + l2 * w / n_cols
        dv, db = dense.T @ e + l2 * v, e.sum()
        gw += dw * dw
        gv += dv * dv
        gb += db * db
        w -= 0.5 * dw / np.sqrt(gw)
        v -= 0.5 * dv / np.sqrt(gv)
        b -= 0.5 * db / np.sqrt(gb)
    return w, v, b


def likelihood_ratio(pos: np.ndarray, neg: np.ndarray, n_pos: float, n_neg: float) -> np.ndarray:
    """G statistic of each feature's two-by-two table, for features that are commoner in the positive class."""
    with np.errstate(divide="ignore", invalid="ignore"):
        cell = lambda o, row, col: np.where(o > 0, o * np.log(o * (n_pos + n_neg) / (row * col)), 0.0)
        all_, none = pos + neg, n_pos + n_neg - pos - neg
        g = 2 * (cell(pos, all_, n_pos) + cell(neg, all_, n_neg) + cell(n_pos - pos, none, n_pos) + cell(n_neg - neg, none, n_neg))
    return np.where(pos * n_neg > neg * n_pos, np.nan_to_num(g), 0.0)


class Chain:
    """weights: word feature -> one weight a category; passes[i][j]: weight of category j's probability in model i > j."""

    def __init__(self, names: list[str]):
        self.names, self.weights, self.passes, self.bias = names, {}, [[] for _ in names], [-20.0] * len(names)

    def fit(self, bags: list[set[str]], targets: np.ndarray, folds: np.ndarray) -> Chain:
        # a feature that fewer than MIN_ROWS toxic texts have cannot pass the test below; such ones are counted by number only
        seen = array("I")
        for bag, t in zip(bags, targets.any(1)):
            if t:
                seen.extend({crc32(f.encode()) for w in bag for f in features(w)})
        number, often = np.unique(np.frombuffer(seen, np.uint32), return_counts=True)
        number = set(number[often >= MIN_ROWS].tolist())
        index: dict[str, int] = {}
        for bag, t in zip(bags, targets.any(1)):
            if t:
                for f in (f for w in bag for f in features(w)):
                    if f not in index and crc32(f.encode()) in number:
                        index[f] = 0
        index = {f: k for k, f in enumerate(sorted(index))}
        # one entry for each text and feature, in the order of both; a text at a time, so nothing but the entries is held
        rows, cols, vals = array("i"), array("i"), array("i")
        for r, bag in enumerate(bags):
            own, often = np.unique(np.array([index[f] for w in bag for f in features(w) if f in index], np.int32), return_counts=True)
            rows.frombytes(np.full(len(own), r, np.int32).tobytes())
            cols.frombytes(own.tobytes())
            vals.frombytes(often.astype(np.int32).tobytes())
        rows, cols, vals = (np.frombuffer(x, np.int32) for x in (rows, cols, vals))
        names, before = list(index), np.zeros((len(bags), 0))
        for c in range(len(self.names)):
            y = targets[:, c].astype(float)
            oof = np.zeros(len(y))
            for f in range(FOLDS):
                out = folds == f
                w, v, b, use = self._one(rows, cols, vals, before, y, ~out, len(index))
                at = out[rows] & use[cols]
                z = np.bincount(rows[at], weights=w[cols[at]] * vals[at], minlength=len(y)) + before @ v + b
                oof[out] = 1 / (1 + np.exp(-np.clip(z[out], -30, 30)))
            w, v, b, use = self._one(rows, cols, vals, before, y, np.ones(len(y), bool), len(index))
            for k in np.flatnonzero(use & (w != 0)):
                self.weights.setdefault(names[k], [0.0] * len(self.names))[c] = float(w[k])
            self.passes[c], self.bias[c] = [float(x) for x in v], float(b)
            before = np.column_stack([before, oof])
        return self

    @staticmethod
    def _one(rows, cols, vals, before, y, train, n_cols):
        """Keep the features that tell the classes apart on the training rows, then fit."""
        pos, every = np.zeros(n_cols), np.zeros(n_cols)
        for k in range(0, len(rows), ENTRIES):
            own = train[rows[k : k + ENTRIES]]
            row, col = rows[k : k + ENTRIES][own], cols[k : k + ENTRIES][own]
            pos += np.bincount(col, weights=y[row], minlength=n_cols)
            every += np.bincount(col, minlength=n_cols)
        neg = every - pos
        gain = likelihood_ratio(pos, neg, y[train].sum(), (1 - y[train]).sum())
        use = np.zeros(n_cols, bool)
        use[np.argsort(-gain, kind="stable")[:MAX_FEATURES]] = True
        use &= gain >= MIN_GAIN
        number = np.cumsum(use) - 1
        at = train[rows] & use[cols]
        row = np.cumsum(train) - 1
        w = np.zeros(n_cols)
        some, v, b = fit_logistic(row[rows[at]], number[cols[at]], vals[at].astype(float), before[train], y[train], int(use.sum()))
        w[use] = some
        return w, v, b, use

    def word(self, w: str):
        """Margins that a word adds to each category, None for most words."""
        total = None
        for f in features(w):
            x = self.weights.get(f)
            if x is not None:
                total = x if total is None else [a + b for a, b in zip(total, x)]
        return total

    def probabilities(self, margins: np.ndarray) -> np.ndarray:
        """margins: rows x categories, without bias; walks the chain."""
        p = np.zeros(margins.shape)
        for c in range(len(self.names)):
            z = margins[:, c] + self.bias[c] + p[:, : len(self.passes[c])] @ np.array(self.passes[c])
            p[:, c] = 1 / (1 + np.exp(-np.clip(z, -30, 30)))
        return p


class WordMargins(dict):
    def __init__(self, chain: Chain):
        self.chain = chain

    def __missing__(self, w: str):
        v = self[w] = self.chain.word(w)
        return v


def sample(docs: DataFrame, labels: DataFrame, positive: int = MAX_POSITIVE, negative: int = MAX_NEGATIVE, id_col: str = "doc_id", text_col: str = "text", lang_col: str = "lang") -> DataFrame:
    """id, text, lang, toxic of a bounded sample of labelled rows, the same for any partitioning."""
    marks = labels.select(F.col("doc_id").alias("__id"), F.col("toxic").alias("__toxic")).where("__id is not null and __toxic is not null")
    marks = marks.groupBy("__id").agg(F.max("__toxic").alias("__toxic"))
    order = [F.xxhash64(F.lit("toxicity sample"), "__id"), F.col("__id")]
    some = marks.where("__toxic = 1").orderBy(*order).limit(positive).unionByName(marks.where("__toxic <> 1").orderBy(*order).limit(negative))
    lang = F.col(lang_col) if lang_col in docs.columns else F.lit(None).cast("string")
    texts = docs.select(F.col(id_col).alias("__id"), F.col(text_col).alias("__text"), lang.alias("__lang"))
    return texts.join(F.broadcast(some), "__id").where("__text is not null")  # at most positive + negative rows are sent


def train(docs: DataFrame, labels: DataFrame, **names) -> Chain:
    rows = sorted(within_bytes(sample(docs, labels, **names)).collect(), key=lambda r: (r["__id"], r["__text"]))
    toxic = np.array([r["__toxic"] == 1 for r in rows], bool)
    if not len(rows) or toxic.all() or not toxic.any():
        return Chain(["toxic"])
    common = {}
    for r, t in zip(rows, toxic):
        if t and r["__lang"]:
            common[r["__lang"]] = common.get(r["__lang"], 0) + 1
    langs = sorted(common, key=lambda k: (-common[k], k))[:LANGUAGES]
    targets = np.column_stack([*[toxic & np.array([r["__lang"] == k for r in rows]) for k in langs], toxic])
    folds = np.array([(r["__id"] * 2654435761 >> 7) % FOLDS for r in rows])
    bags = []
    while rows:  # a text goes once its words are taken
        bags.append({intern(w) for w in words(rows.pop()["__text"].lower())})
    return Chain([*[f"toxic_{k}" for k in langs], "toxic"]).fit(bags[::-1], targets, folds)


def evaluate(docs: DataFrame, labels: DataFrame, threshold: float = THRESHOLD) -> dict[str, float]:
    """Recall and false positive rate on the labelled rows with crc32(id) mod 5 = 0, by a chain trained on the others."""
    out = F.crc32(F.col("doc_id").cast("string")) % 5 == 0
    truth = labels.where(out).where("doc_id is not null and toxic is not null").groupBy("doc_id").agg(F.max("toxic").alias("truth"))
    r = score(docs, labels.where(~out), threshold).select("doc_id", F.col("toxic").alias("said")).join(truth, "doc_id")
    n = r.selectExpr("count_if(truth = 1)", "count_if(truth = 1 and said)", "count_if(truth <> 1)", "count_if(truth <> 1 and said)").first()
    return {"toxic": n[0], "recall": n[1] / max(1, n[0]), "clean": n[2], "false_positives": n[3] / max(1, n[2])}


def _scorer(chain: Chain):
    known = WordMargins(chain)

    def score(texts: list[str | None]) -> np.ndarray:
        margins = np.zeros((len(texts), len(chain.names)))
        for i, t in enumerate(texts):
            for v in map(known.__getitem__, set(words(t.lower())) if t else ()):
                if v is not None:
                    margins[i] += v
        if len(known) > CACHE_WORDS:
            known.clear()
        return chain.probabilities(margins)

    return score


def score(docs: DataFrame, labels: DataFrame, threshold: float = THRESHOLD, id_col: str = "doc_id", text_col: str = "text", lang_col: str = "lang") -> DataFrame:
    """doc_id, toxic_score, toxic, categories (comma-joined, those at the threshold), probabilities array<double>."""
    shared = docs.sparkSession.sparkContext.broadcast(train(docs, labels, id_col=id_col, text_col=text_col, lang_col=lang_col))

    def make():
        chain = shared.value
        scorer = _scorer(chain)

        def work(ids, texts):
            p = np.round(scorer(texts), 9)
            return {"doc_id": ids, "toxic_score": p[:, -1].tolist(), "toxic": (p[:, -1] >= threshold).tolist(), "categories": [",".join(n for n, x in zip(chain.names, row) if x >= threshold) for row in p], "probabilities": p.tolist()}

        return work

    return map_rows(id_text(docs, id_col, text_col), make, "doc_id long, toxic_score double, toxic boolean, categories string, probabilities array<double>")


def drop_toxic(docs: DataFrame, labels: DataFrame, threshold: float = THRESHOLD, id_col: str = "doc_id", text_col: str = "text", lang_col: str = "lang") -> DataFrame:
    """The rows of docs, all columns, whose toxic probability is below the threshold; one narrow pass."""
    import pyarrow as pa

    shared = docs.sparkSession.sparkContext.broadcast(train(docs, labels, id_col=id_col, text_col=text_col, lang_col=lang_col))
    at = docs.columns.index(text_col)

    def run(batches):
        scorer = _scorer(shared.value)
        for b in (part for whole in batches for part in slices(whole, at)):
            yield b.filter(pa.array(scorer(b.column(at).to_pylist())[:, -1] < threshold, type=pa.bool_()))

    return small_batches(docs).mapInArrow(run, docs.schema)
