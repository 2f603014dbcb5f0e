"""Personal data and secrets by bootstrapped contextual extraction.

Seeds are what the base grammars find (e-mail, IP, card, phone) and, for secrets, whole tokens that mix letters and digits often
enough. One pass over the texts notes the seeds and every other identifier-shaped string, each with the lexical patterns of its
place: the field that it is assigned to, the words before and behind with digits folded, and for a token its first
letters and length. Patterns and instances form a graph that Spark scores in rounds: a pattern is worth the share
of confident instances of its kind among these and the mentions that contradict the kind, an instance is worth
1 - prod(1 - worth) over its patterns. A string of another shape contradicts a kind; so does a number with a wrong check
digit for cards, one with a part over 255 for IPs, and for secrets a string that is no seed. An unknown string that could be a
phone or an e-mail speaks neither way. Strings that reach the threshold are found; in later rounds they
support patterns like seeds do, until no new one appears. A secret seed supports its patterns, but is itself a span only
if one of them is worth the threshold: a lone checksum in prose stays.

Null and empty texts have no spans. Added spans never touch base spans. One row per input row, repeated rows included.
Copies of a text count as one document.
"""

from __future__ import annotations

import re
from bisect import bisect_left

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .textmap import id_text, keep, map_rows

KINDS = ("email", "ip", "card", "phone")
#: Kinds of added spans, in the order of the span list.
ALL_KINDS = (*KINDS, "secret")
#: A pattern counts from so many different instances and documents on, and at this worth; an instance at the same worth.
MIN_INSTANCES, MIN_DOCS, WORTH = 3, 3, 0.85
#: Kinds that have no check digit or range which an unknown string of their shape must have failed.
OPEN = ("email", "phone")
#: A seed of a secret has so many characters and changes so often between letters and digits; other tokens of this length may become one.
SECRET_CHARS, SECRET_CHANGES, TOKEN_CHARS = 16, 3, 8

_DOMAIN = re.compile(r"@[A-Za-z0-9-]+(?:\.[A-Za-z0-9-]+)+")
_LOCAL = frozenset("ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789._%+-")
_IP = re.compile(r"(?<![0-9])[0-9]++(?:\.[0-9]++){3}")
_CARD = re.compile(r"[0-9](?:[\x20-]?[0-9])++")
_PHONE = re.compile(r"\+[0-9][\x20().0-9-]+[0-9]")
_DIGIT = re.compile(r"[0-9]")
_NUMBER = re.compile(r"(?<!\w)[0-9](?:[\x20().-]{0,2}[0-9]){5,}(?!\w)")
_TOKEN = re.compile(rf"(?<!\w)[A-Za-z0-9]{{{TOKEN_CHARS},}}+(?!\w)")
_ASSIGNED = re.compile(r"(?<!\w)[A-Za-z_]\w*+[\"']?[\x20\t]*=[\x20\t]*[\"']?([^\s\"',;&<>()=]{6,})")
_FIELD = re.compile(r"([A-Za-z_][\w.-]*)[\"']?\s*[=:]>?\s*[\"']?\Z")
_CAPITALS = re.compile(rf"[A-Z]{{{SECRET_CHARS}}}")
_CHANGE = re.compile(r"(?<=[0-9])(?=[A-Za-z])|(?<=[A-Za-z])(?=[0-9])")
_AT = re.compile(r"[^\s@]{1,64}@[^\s@]{1,64}")
_DIGITS = re.compile(r"[0-9]+")
_BEFORE, _AFTER = re.compile(r"(\S+)\s+(\S+)\s*\Z"), re.compile(r"\S*\s+(\S+)")


def luhn(digits: str) -> bool:
    odd = sum(int(d) for d in digits[-1::-2])
    return (odd + sum(sum(divmod(2 * int(d), 10)) for d in digits[-2::-2])) % 10 == 0


def digits(s: str) -> str:
    return "".join(_DIGIT.findall(s))


def emails(text: str) -> list[tuple[int, int]]:
    """Leftmost matches, found from each @ so that long runs without one cost nothing."""
    out, done, at = [], 0, text.find("@")
    while at >= 0:
        s = at
        while s > done and text[s - 1] in _LOCAL:
            s -= 1
        m = _DOMAIN.match(text, at) if s < at else None
        if m:
            out.append((s, m.end()))
            done = m.end()
        at = text.find("@", max(at + 1, done))
    return out


def base_spans(text: str | None) -> list[list[tuple[int, int]]]:
    """Valid spans by kind, in the order of KINDS."""
    if not text:
        return [[], [], [], []]
    found = [emails(text) if "@" in text else []]
    if not _DIGIT.search(text):
        return [*found, [], [], []]
    found.append([m.span() for m in _IP.finditer(text) if all(len(p.lstrip("0")) <= 3 and int(p) <= 255 for p in m.group().split("."))])
    found.append([m.span() for m in _CARD.finditer(text) if 13 <= len(d := digits(m.group())) <= 19 and luhn(d)])
    found.append([m.span() for m in _PHONE.finditer(text) if 9 <= len(digits(m.group())) <= 15] if "+" in text else [])
    return found


def fitting_kinds(s: str) -> list[str]:
    """Kinds that an identifier-shaped string could be."""
    if "@" in s:
        return ["email"]
    n, out = len(digits(s)), []
    if s.count(".") == 3 and re.fullmatch(r"[0-9.]+", s):
        out.append("ip")
    if 12 <= n <= 20 and re.fullmatch(r"[0-9 -]+", s):
        out.append("card")
    if 7 <= n <= 15:
        out.append("phone")
    return out


def free(spans: list[tuple[int, int]], taken: list[tuple[int, int]]) -> list[tuple[int, int]]:
    """The spans that touch none of the taken ones."""
    taken = sorted(taken)
    starts, ends = [a for a, _ in taken], [b for _, b in taken]
    out = []
    for a, b in spans:
        k = bisect_left(starts, b)
        if not k or ends[k - 1] <= a:
            out.append((a, b))
    return out


def others(text: str, taken: list[tuple[int, int]]) -> tuple[list[tuple[int, int]], list[tuple[int, int]]]:
    """Identifier-shaped strings that touch no base span: numbers and addresses, and tokens that could be secrets."""
    digit = _DIGIT.search(text)
    plain = [m.span() for m in _NUMBER.finditer(text)] if digit else []
    plain = free(plain + ([m.span() for m in _AT.finditer(text)] if "@" in text else []), taken)
    tokens = [m.span() for m in _TOKEN.finditer(text) if token_like(m.group())] if digit or _CAPITALS.search(text) else []
    tokens = free(tokens, taken + plain)
    if "=" in text:
        tokens += free([m.span(1) for m in _ASSIGNED.finditer(text)], taken + plain + tokens)
    return plain, tokens


def token_like(s: str) -> bool:
    """Letters and digits mixed, or a long run of capitals; other runs of letters are words."""
    return (len(s) >= SECRET_CHARS and s.isupper()) if s.isalpha() else not s.isdigit()


def secret_seed(token: str) -> bool:
    return len(token) >= SECRET_CHARS and token.isalnum() and len(_CHANGE.findall(token)) >= SECRET_CHANGES


def folded(word: str) -> str:
    return _DIGITS.sub("0", word.lower())


def patterns(text: str, start: int, end: int, token: bool = False) -> list[str]:
    """Lexical patterns of a place; `_` stands for the string."""
    head = text[max(0, start - 80) : start]
    before, after = _BEFORE.search(head), _AFTER.match(text[end : end + 60])
    l2, l1 = (folded(before.group(1)), folded(before.group(2))) if before else ("", folded(head[-40:].strip()))
    r = folded(after.group(1)) if after else ""
    out = [f"{l2} {l1} _", f"{l1} _ {r}", f"{l1} _"]
    field = _FIELD.search(head)
    if field:
        out.append(f"{folded(field.group(1))} = _")
    if token:
        out.append(f"{text[start : start + 4]}* {end - start}")
    return out


def mentions(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, text_key, base array<struct<k,s,e>>, notes array<struct<kind,fits,s,e,value,patterns>> (kind null: not a seed).
    The text goes last, as map_rows wants it."""

    def make():
        def work(ids, keys, texts):
            base, notes = [], []
            for t in texts:
                found = base_spans(t)
                flat = [(k, s, e) for k, kind in enumerate(found) for s, e in kind]
                base.append([{"k": k, "s": s, "e": e} for k, s, e in flat])
                if not t or not (flat or "@" in t or "=" in t or _DIGIT.search(t) or _CAPITALS.search(t)):
                    notes.append([])
                    continue
                plain, tokens = others(t, [x[1:] for x in flat])
                rows = [(KINDS[k], s, e, [KINDS[k]], False) for k, s, e in flat]
                rows += [(None, s, e, f, False) for s, e in plain if (f := fitting_kinds(t[s:e]))]
                rows += [("secret" if secret_seed(t[s:e]) else None, s, e, ["secret"], True) for s, e in tokens]
                notes.append([{"kind": k, "fits": f, "s": s, "e": e, "value": t[s:e] if token else t[s:e].lower(), "patterns": patterns(t, s, e, token)} for k, s, e, f, token in rows])
            return {"doc_id": ids, "text_key": keys, "base": base, "notes": notes}

        return work

    return map_rows(id_text(docs, id_col, text_col).select("doc_id", F.xxhash64("text").alias("text_key"), "text"), make, "doc_id long, text_key long, base array<struct<k:int,s:long,e:long>>, notes array<struct<kind:string,fits:array<string>,s:long,e:long,value:string,patterns:array<string>>>")


def discover(edges: DataFrame, worth: float = WORTH, min_instances: int = MIN_INSTANCES, min_docs: int = MIN_DOCS) -> DataFrame:
    """Score the pattern-instance graph; edges(pattern, value, kind, fits, n, docs). Gives (value, kind, worth) of what is found.

    Joins go by value or pattern and have one row a key on one side, so Spark can split a hot key of the other.
    """
    per = edges.groupBy("pattern").agg(F.count("*").alias("instances"), F.sum("n").alias("total"), F.sum("docs").alias("docs"))
    strong = per.where((F.col("instances") >= min_instances) & (F.col("docs") >= min_docs)).select("pattern", "total")
    edges = keep(edges.join(strong, "pattern"))  # no other pattern can ever be worth anything
    seeds = edges.where("kind is not null").select("value", "kind").distinct().withColumn("worth", F.lit(1.0))
    totals = edges.groupBy("pattern").agg(F.first("total").alias("total"))
    maybe = edges.where("kind is null").select("pattern", "value", "n", F.explode(F.array_intersect("fits", F.array(*[F.lit(k) for k in OPEN]))).alias("kind"))
    # what may be found: unknown strings, and secret seeds, which need a pattern
    wanted = edges.where("kind is null or kind = 'secret'")
    known, size = seeds, 0
    while True:
        undecided = maybe.join(known, ["value", "kind"], "left_anti").groupBy("pattern", "kind").agg(F.sum("n").alias("undecided"))
        support = edges.select("pattern", "value", "n", "docs").join(known, "value").groupBy("pattern", "kind").agg(F.sum(F.col("worth") * F.col("n")).alias("good"), F.count("*").alias("instances"), F.sum("docs").alias("docs"))
        counted = F.col("total") - F.coalesce("undecided", F.lit(0))
        good = support.join(totals, "pattern").join(undecided, ["pattern", "kind"], "left").withColumn("score", F.col("good") / (counted + 0.5)).where((F.col("score") >= worth) & (F.col("instances") >= min_instances) & (F.col("docs") >= min_docs))
        fresh = wanted.join(good.select("pattern", F.col("kind").alias("as_kind"), "score"), "pattern").where(F.array_contains("fits", F.col("as_kind")))
        found = keep(fresh.groupBy("value", F.col("as_kind").alias("kind")).agg((1 - F.exp(F.sum(F.log1p(-F.least(F.col("score"), F.lit(0.999)))))).alias("worth")).where(F.col("worth") >= worth))
        before, size = size, found.count()
        if size == before:
            return found
        known = seeds.unionByName(found.join(seeds.select("value", "kind"), ["value", "kind"], "left_anti"))


def find(docs: DataFrame, worth: float = WORTH, min_instances: int = MIN_INSTANCES, min_docs: int = MIN_DOCS, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, n_email, n_ip, n_card, n_phone (base spans), base_sha256, spans, n_added, n_spans, text_key."""
    noted = keep(mentions(docs, id_col, text_col).withColumn("rid", F.monotonically_increasing_id()))
    each = noted.select("rid", "text_key", F.explode("notes").alias("m")).select("rid", "text_key", "m.*")
    edges = each.select("text_key", "value", "kind", "fits", F.explode("patterns").alias("pattern")).groupBy("pattern", "value", "kind", "fits").agg(F.count("*").alias("n"), F.count_distinct("text_key").alias("docs"))
    new = discover(keep(edges), worth, min_instances, min_docs)
    code = F.create_map(*[x for k, name in enumerate(ALL_KINDS) for x in (F.lit(name), F.lit(k))])
    one = new.groupBy("value").agg(F.max_by("kind", F.struct(F.col("worth"), F.col("kind"))).alias("as_kind"))
    added = each.where("kind is null or kind = 'secret'").join(one, "value").select("rid", F.struct(code[F.col("as_kind")].alias("k"), "s", "e").alias("x")).groupBy("rid").agg(F.collect_list("x").alias("added"))
    rows = noted.drop("notes").join(added, "rid", "left").withColumn("added", F.coalesce("added", F.array().cast("array<struct<k:int,s:long,e:long>>")))
    names = F.array(*[F.lit(k) for k in ALL_KINDS])
    text = lambda spans: F.array_join(F.transform(F.array_sort(spans), lambda x: F.concat_ws(":", F.element_at(names, x["k"] + 1), x["s"], x["e"])), ",")
    count = lambda k: F.size(F.filter("base", lambda x: x["k"] == k)).cast("long")
    return rows.select("doc_id", *[count(k).alias(f"n_{name}") for k, name in enumerate(KINDS)], F.sha2(text(F.col("base")), 256).alias("base_sha256"), text(F.concat("base", "added")).alias("spans"), F.size("added").cast("long").alias("n_added"), (F.size("base") + F.size("added")).cast("long").alias("n_spans"), "text_key")


def mask(docs: DataFrame, found: DataFrame, text_col: str = "text") -> DataFrame:
    """Texts with each span replaced by its kind in brackets; found(text_key, spans) as returned by find(). The
    spans belong to the text, so rows of one id with different texts are masked each by its own."""
    @F.pandas_udf("string")
    def hide(texts: pd.Series, spans: pd.Series) -> pd.Series:
        def one(t, s):
            if t is None or not s:
                return t
            marks = sorted(((int(a), int(b), k) for k, a, b in (x.split(":") for x in s.split(","))), reverse=True)
            limit = len(t)
            for a, b, k in marks:
                if b <= limit:
                    t, limit = f"{t[:a]}[{k}]{t[b:]}", a
            return t

        return pd.Series([one(t, s) for t, s in zip(texts, spans)])

    spans = found.select(F.col("text_key").alias("__key"), F.col("spans").alias("__spans")).dropDuplicates(["__key"])
    return docs.join(spans, F.xxhash64(F.col(text_col).cast("string")) == F.col("__key"), "left").withColumn(text_col, hide(text_col, "__spans")).drop("__key", "__spans")
