"""Token counts by prefix dynamic programming over a public byte-level BPE vocabulary.

The pre-tokeniser cuts a text into pieces that merges never cross. Inside a piece, the greedy merge result of every
prefix is settled by one rule: the encoding of a prefix ends in the one token `t` for which the encoding of the rest ends
in a token `u` such that `u t` re-encodes to itself. So one pass over the bytes of a piece stores, for each prefix, its
last token and its count, and the count of any prefix of the text is the count at the start of its piece plus a table
entry. Truncation to a budget and length filters read this table; nothing is encoded again.

Null and empty texts have no tokens. The special string of the vocabulary counts as one token wherever it stands, as the library does by default.
"""

from __future__ import annotations

import json
from functools import lru_cache

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .textmap import id_text, map_rows, small_batches

#: Fixed values of the public vocabulary: its pre-tokeniser pattern and special strings are read from the tokenizer package and file.
LIMIT = 1024
#: Pieces whose counts a worker keeps in each of two generations; what the older one has not lent by then is forgotten.
CACHE_PIECES = 300_000
#: Pieces of more letters are not cached.
CACHE_BYTES = 64


def byte_letters() -> dict[str, int]:
    """The public byte-to-letter table: printable bytes stand for themselves, the others for letters from 256 on."""
    plain = [*range(33, 127), *range(161, 173), *range(174, 256)]
    rest = [b for b in range(256) if b not in set(plain)]
    return {chr(b): b for b in plain} | {chr(256 + k): b for k, b in enumerate(rest)}


class PrefixCounter:
    """Exact token counts of every prefix under a byte-level BPE file."""

    def __init__(self, path: str, pattern: str):
        import regex

        data = json.load(open(path, encoding="utf-8"))
        letters = byte_letters()
        raw = lambda s: bytes(letters[c] for c in s)
        vocab, merges = data["model"]["vocab"], data["model"]["merges"]
        self.specials = [t["content"] for t in data["added_tokens"]]
        self.ids = {raw(t): i for t, i in vocab.items() if t not in self.specials}
        pairs = (m if isinstance(m, list) else m.split(" ") for m in merges)
        self.rank = {}
        self.parts = {}
        for r, (a, b) in enumerate(pairs):
            x, y = raw(a), raw(b)
            self.rank[x, y] = r
            self.parts.setdefault(x + y, (x, y))
        self.made = {t: self.rank[p] for t, p in self.parts.items()}
        self.longest = max(map(len, self.ids))
        self.pieces = regex.compile(pattern).findall
        self.spans = regex.compile(pattern).finditer
        self.cut = regex.compile("(" + "|".join(regex.escape(s) for s in self.specials) + ")").split if self.specials else None
        self.counts: dict[str, int] = {}
        self.older: dict[str, int] = {}
        self.fits = lru_cache(1 << 18)(self._fits)

    def _fits(self, u: bytes, t: bytes) -> bool:
        """Whether greedy merging of u + t leaves exactly u and t.

        Undo the merges of both tokens from the latest back. Whenever the two pieces that touch could merge with a rank
        that comes before the merges undone so far, that merge would have come first and the boundary is lost. At equal
        rank the pair further left goes first, hence the 1 on the right side.
        """
        limit, made, parts = 1 << 60, self.made, self.parts
        while True:
            if self.rank.get((u, t), limit) < limit:
                return False
            a, b = made.get(u, -1), made.get(t, -1)
            if a < 0 and b < 0:
                return True
            if a > b:
                limit, u = a, parts[u][1]
            else:
                limit, t = b + 1, parts[t][0]

    def table(self, data: bytes) -> list[int]:
        """counts[i]: tokens of the encoding of data[:i]."""
        counts, last = [0] * (len(data) + 1), [b""] * (len(data) + 1)
        ids, longest, fits = self.ids, self.longest, self.fits
        for end in range(1, len(data) + 1):
            for start in range(max(0, end - longest), end):
                t = data[start:end]
                if t in ids and (start == 0 or (last[start] and fits(last[start], t))):
                    if start == 0 or counts[start]:
                        counts[end], last[end] = counts[start] + 1, t
                        break
        return counts

    def piece(self, p: str) -> int:
        n = self.counts.get(p)
        if n is None:
            n = self.older.get(p)
            if n is None:
                raw = p.encode()
                n = 1 if raw in self.ids else self.table(raw)[-1]
            if len(p) <= CACHE_BYTES:
                if len(self.counts) >= CACHE_PIECES:
                    self.older, self.counts = self.counts, {}
                self.counts[p] = n
        return n

    def plain_parts(self, text: str) -> list[str]:
        return self.cut(text) if self.cut and any(s in text for s in self.specials) else [text]

    def count(self, text: str | None) -> int:
        total, known = 0, self.counts
        for k, part in enumerate(self.plain_parts(text or "")):
            if k % 2:
                total += 1
                continue
            for p in self.pieces(part):
                n = known.get(p)
                total += n if n is not None else self.piece(p)
        return total

    def prefix_counts(self, text: str | None) -> list[int]:
        """Tokens of the encoding of text[:i] for each code point i, by table only; inside a character the next whole one counts."""
        out = [0]
        base = 0
        for k, part in enumerate(self.plain_parts(text or "")):
            if k % 2:  # inside the special string, its beginning is ordinary text
                inner = self._plain_prefix(part)
                out.extend(base + n for n in inner[1:-1])
                base += 1
                out.append(base)
                continue
            inner = self._plain_prefix(part)
            out.extend(base + n for n in inner[1:])
            base += inner[-1]
        return out

    def _plain_prefix(self, text: str) -> list[int]:
        """A prefix that ends in white space or in a contraction is cut otherwise than the whole text; the rest is table look-up."""
        out = [0] * (len(text) + 1)
        done, blank = 0, None  # tokens of the pieces so far; start of the white space right before, and tokens before it
        for m in self.spans(text):
            (s, e), raw = m.span(), m.group()
            tab, at = self.table(raw.encode()), 0
            for j, c in enumerate(raw, s + 1):
                at += len(c.encode())
                out[j] = done + tab[at]
            start, before = blank or (s, done)
            if raw.isspace():
                for j in range(s + 1, e + 1):
                    out[j] = before + self.table(text[start:j].encode())[-1]
                blank = start, before
            else:
                if raw[0].isspace():
                    out[s + 1] = before + self.table(text[start : s + 1].encode())[-1]
                elif raw[0] == "'":
                    for j in range(s + 1, e):
                        out[j] = done + sum(self.table(p.encode())[-1] for p in self.pieces(text[s:j]))
                blank = None
            done += tab[-1]
        return out

    def fit(self, text: str | None, budget: int) -> int:
        """Largest number of code points whose encoding has at most `budget` tokens; a longer prefix may have fewer tokens than a shorter one."""
        counts = self.prefix_counts(text)
        return max(i for i, n in enumerate(counts) if n <= max(budget, 0))


@lru_cache(2)
def counter(path: str, pattern: str) -> PrefixCounter:
    return PrefixCounter(path, pattern)


def vocabulary(name: str = "byte_bpe_50k.json") -> tuple[str, str]:
    """Where the public vocabulary lies on this machine and its pattern; never copied, so each executor opens its own."""
    from reachcover import _tokenizer_assets as P

    return P.path(name), P.PATTERN


def count_tokens(docs: DataFrame, name: str = "byte_bpe_50k.json", limit: int = LIMIT, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, n_bytes, n_tokens, over_limit, one row per input row."""

    def make():
        c = counter(*vocabulary(name))

        def work(ids, sizes, texts):
            n = [c.count(t) for t in texts]
            return {"doc_id": ids, "n_bytes": sizes, "n_tokens": n, "over_limit": [x > limit for x in n]}

        return work

    rows = id_text(docs, id_col, text_col).select("doc_id", F.coalesce(F.octet_length("text"), F.lit(0)).cast("long").alias("n_bytes"), "text")
    return map_rows(rows, make, "doc_id long, n_bytes long, n_tokens long, over_limit boolean")


def truncate(docs: DataFrame, budget: int, name: str = "byte_bpe_50k.json", text_col: str = "text") -> DataFrame:
    """Each text cut to its longest prefix within `budget` tokens; other columns stay; null stays null."""
    import pyarrow as pa

    at = docs.columns.index(text_col)

    def run(batches):
        c = counter(*vocabulary(name))
        for b in batches:
            cut = [t if t is None or c.count(t) <= budget else t[: c.fit(t, budget)] for t in b.column(at).to_pylist()]
            yield b.set_column(at, b.schema.field(at), pa.array(cut, type=b.schema.field(at).type))

    return small_batches(docs).mapInArrow(run, docs.schema)


def prefix_table(docs: DataFrame, name: str = "byte_bpe_50k.json", id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, counts array<int>: entry i is the token count of the first i code points."""

    def make():
        c = counter(*vocabulary(name))
        return lambda ids, texts: {"doc_id": ids, "counts": [c.prefix_counts(t) for t in texts]}

    return map_rows(id_text(docs, id_col, text_col), make, "doc_id long, counts array<int>")


def count_by_budget(table: DataFrame, budgets: list[int]) -> DataFrame:
    """For each budget, how many code points of each text fit: answered from the stored table, without the vocabulary."""
    rows = table.select("doc_id", "counts", F.explode(F.array(*[F.lit(b) for b in budgets])).alias("budget"))
    return rows.select("doc_id", "budget", F.expr("array_max(transform(counts, (x, i) -> if(x <= budget, i, 0)))").cast("long").alias("n_chars"))
