"""Benchmark decontamination: one Aho-Corasick automaton over the normalised test items, each text scanned once.

Normal form: A-Z lower-cased, words are runs of ASCII letters, digits and non-ASCII characters. A pattern is a
window of `width` consecutive item words (a shorter item is one window). The automaton reads words, each as two symbols that
number the items' vocabulary, so a pattern matches whole words only and a node has few children; hits are mapped back to
words and from there to code points of the original text. A Python worker builds it once and holds about 1 KB for each
item word (measured: 170 MB for 1.05 MB of items), which is why the items may have MAX_WORDS words at most.

Null and empty texts and items have no words: nothing is hit. Repeated items (same text, other id) each count; items
with a null id are left out. The result has one row per input row.
"""

from __future__ import annotations

import hashlib
import re
import uuid

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .textmap import id_text, map_rows, slices, small_batches

WIDTH = 10
#: Words of all items (about 1 GB of automaton in each Python worker); beyond, the caller splits the items and unites the results.
MAX_WORDS = 1_000_000
#: First symbols start at 1, second ones behind them; 0 stands for words that no item has.
SECOND = 4096
UNKNOWN = "\0\0"

_NORMAL = bytes(c + 32 if 65 <= c <= 90 else c if 48 <= c <= 57 or 97 <= c <= 122 or c >= 128 else 32 for c in range(256))
_WORD = re.compile(rb"[0-9A-Za-z\x80-\xff]+")


def words_of(text: str | None) -> list[bytes]:
    return text.encode().translate(_NORMAL).split() if text else []


def windows_of(words: list[bytes], width: int) -> set[bytes]:
    if len(words) <= width:
        return {b" ".join(words)} if words else set()
    return {b" ".join(words[i : i + width]) for i in range(len(words) - width + 1)}


def bench_items(benchmark: DataFrame, id_col: str = "item_id", text_col: str = "text", limit: int = MAX_WORDS) -> list[tuple]:
    """Collect the items after checking that they have at most `limit` words."""
    items = benchmark.select(F.col(id_col).alias("i"), F.col(text_col).cast("string").alias("t")).where("i is not null")
    size = items.agg(F.sum(F.regexp_count("t", F.lit("[0-9A-Za-z[^\\x00-\\x7F]]+")))).first()[0] or 0
    if size > limit:
        raise ValueError(f"the benchmark holds {size} words, more than the {limit} that an automaton may have in each worker; split it and unite the results")
    return [(r.i, r.t) for r in items.collect()]


class Matcher:
    """The automaton over all windows; `owners` has the items of each window by number."""

    def __init__(self, items: list[tuple], width: int):
        import ahocorasick

        wins: dict[bytes, list] = {}
        for i, text in items:
            for w in windows_of(words_of(text), width):
                wins.setdefault(w, []).append(i)
        vocabulary = sorted({w for win in wins for w in win.split()})
        fan = max(2, int(len(vocabulary) ** 0.5) + 1)
        self.symbols = {w: chr(1 + k // fan) + chr(SECOND + k % fan) for k, w in enumerate(vocabulary)}
        self.size = [w.count(b" ") + 1 for w in wins]
        self.owners = [tuple(x) for x in wins.values()]
        self.automaton = ahocorasick.Automaton(ahocorasick.STORE_INTS)
        for k, win in enumerate(wins):
            self.automaton.add_word("".join(map(self.symbols.__getitem__, win.split())), k)
        self.empty = not wins
        if wins:
            self.automaton.make_automaton()

    def hits(self, words: list[bytes]) -> tuple[set[int], set]:
        """Numbers of the words that are hit, and the items whose windows occur."""
        hit: set[int] = set()
        items: set = set()
        if words and not self.empty:
            get = self.symbols.get
            for end, k in self.automaton.iter("".join([get(w, UNKNOWN) for w in words])):
                hit.update(range((end + 1) // 2 - self.size[k], (end + 1) // 2))
                items.update(self.owners[k])
        return hit, items


_matchers: dict = {}


def shared_matcher(docs: DataFrame, items: list[tuple], width: int):
    """A function that gives the matcher in any task. A worker process builds it once and keeps the last one only."""
    sent, key = docs.sparkSession.sparkContext.broadcast(items), uuid.uuid4().hex

    def matcher() -> Matcher:
        from reachcover.llm import decontam  # the module's own dict, also where this function came pickled

        known = decontam._matchers
        if key not in known:
            known.clear()
            known[key] = Matcher(sent.value, width)
        return known[key]

    return matcher


def scan(docs: DataFrame, benchmark: DataFrame, width: int = WIDTH, id_col: str = "doc_id", text_col: str = "text", item_col: str = "item_id", item_text: str = "text") -> DataFrame:
    """doc_id, n_words, n_hit, n_items, items_sha256, items array<string>, spans array<struct<start,end>> (code points, end exclusive)."""
    matcher = shared_matcher(docs, bench_items(benchmark, item_col, item_text), width)

    def make():
        found = matcher()

        def work(ids, texts):
            out = {k: [] for k in ("doc_id", "n_words", "n_hit", "n_items", "items_sha256", "items", "spans")}
            for i, text in zip(ids, texts):
                words = words_of(text)
                hit, items = found.hits(words)
                names = sorted(str(x) for x in items)
                out["doc_id"].append(i)
                out["n_words"].append(len(words))
                out["n_hit"].append(len(hit))
                out["n_items"].append(len(names))
                out["items_sha256"].append(hashlib.sha256(",".join(names).encode()).hexdigest())
                out["items"].append(names)
                out["spans"].append(_spans(text, hit) if hit else [])
            return out

        return work

    return map_rows(id_text(docs, id_col, text_col), make, "doc_id long, n_words long, n_hit long, n_items long, items_sha256 string, items array<string>, spans array<struct<start:long,end:long>>")


def _spans(text: str, hit: set[int]) -> list[dict]:
    """Runs of consecutive hit words, as code points of the original text."""
    raw = text.encode()
    bounds = [m.span() for m in _WORD.finditer(raw)]
    runs: list[list[int]] = []
    for k in sorted(hit):
        if runs and runs[-1][1] == k - 1:
            runs[-1][1] = k
        else:
            runs.append([k, k])
    point = lambda b: len(raw[:b].decode())
    return [{"start": point(bounds[a][0]), "end": point(bounds[b][1])} for a, b in runs]


def drop_contaminated(docs: DataFrame, benchmark: DataFrame, max_share: float = 0.0, **names) -> DataFrame:
    """Keep the rows of `docs` (all columns) of which at most `max_share` of the words are hit; null texts stay."""
    return cut_or_drop(docs, benchmark, "drop", max_share, **names)


def cut_or_drop(docs: DataFrame, benchmark: DataFrame, how: str = "drop", max_share: float = 0.0, width: int = WIDTH, text_col: str = "text", item_col: str = "item_id", item_text: str = "text") -> DataFrame:
    """One pass over whole rows: `drop` removes rows with a larger hit share than max_share, `cut` removes the hit passages only."""
    import pyarrow as pa

    matcher = shared_matcher(docs, bench_items(benchmark, item_col, item_text), width)
    at = docs.columns.index(text_col)

    def run(batches):
        found_in = matcher()
        for batch in (part for whole in batches for part in slices(whole, at)):
            texts = batch.column(at).to_pylist()
            words = [words_of(t) for t in texts]
            found = [(found_in.hits(w)[0], len(w)) for w in words]
            if how == "drop":
                yield batch.filter(pa.array([n == 0 or len(h) <= max_share * n for h, n in found], type=pa.bool_()))
            else:
                fixed = [_cut(t, h) if h else t for t, (h, _) in zip(texts, found)]
                yield batch.set_column(at, batch.schema.field(at), pa.array(fixed, type=batch.schema.field(at).type))

    return small_batches(docs).mapInArrow(run, docs.schema)


def _cut(text: str, hit: set[int]) -> str:
    out, at = [], 0
    for s in _spans(text, hit):
        out.append(text[at : s["start"]])
        at = s["end"]
    return "".join([*out, text[at:]])
