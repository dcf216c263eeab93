"""Personal data by bootstrapped contextual extraction.

Base spans (email, ip, card, phone) come from fixed patterns. Identifier-like tokens (ID_LENGTH or more letters, digits,
`_`, `-`, with ID_DIGITS digits or more, outside base spans) are what may be found besides, as spans of kind `id`. Cards
and keys (such tokens of KEY_LENGTH characters or more with letters and digits) are the seed entities of that kind;
emails, addresses and phones are entities of other kinds and speak against a pattern.

A lexical pattern is what stands before an entity: the last two words (a part of the entity's own word before it counts
as one), and, if an operator (`=`, `:` or `#`) ends them, that operator after any word, a wildcard. On the graph of
patterns and distinct instances Spark scores in rounds: a pattern's confidence is the mean confidence of its instances
(seeds 1, other kinds 0), an unseen instance's is that at least one of its patterns is right. Patterns of enough
confident instances and high confidence then mark the identifiers that follow them, seen or not.

Patterns and candidates meet in joins, so neither the driver nor a task holds all patterns; a text is known there by its
md5. Null texts are empty and have no spans. Repeated rows each get theirs. An empty table learns no patterns. Ties:
overlapping spans are replaced from the left, the longer first. Other columns, whatever their names, stay as they are.
"""

from __future__ import annotations

import hashlib
import re
from bisect import bisect_right

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from placematch.llm.common import Scratch, text_pass

KINDS = ("email", "ip", "card", "phone")
ID_LENGTH, ID_DIGITS, KEY_LENGTH = 8, 4, 32
PATTERNS_AT_ONCE = 100_000  # patterns that are broadcast to where candidates are; more are joined by a shuffle
LONG = 64  # longer words stand in a pattern by a hash and their last two characters
_LOCAL = frozenset("ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789._%+-")
_DOMAIN = re.compile(r"[A-Za-z0-9-]+(?:\.[A-Za-z0-9-]+)+")
_IP = re.compile(r"(?<![0-9])[0-9]++(?:\.[0-9]++){3}")
_CARD = re.compile(r"[0-9](?:[\x20-]?[0-9])++")
_PHONE = re.compile(r"\+[0-9][\x20().0-9-]+[0-9]")
_DIGITS = re.compile(r"[0-9]+")
_TOKEN = re.compile(r"[A-Za-z0-9_-]*")
_TOKEN_SET = frozenset("ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789_-")
_NOT_DIGIT = re.compile(r"[^0-9]+")
_WORD = re.compile(r"\S+")
_QUOTES = "\"'`<("


def luhn(digits: str) -> bool:
    total = 0
    for i, c in enumerate(reversed(digits)):
        d = ord(c) - 48
        total += d if i % 2 == 0 else d * 2 - 9 * (d > 4)
    return total % 10 == 0


def base_spans(text: str | None) -> list[tuple[str, int, int]]:
    """(kind, start, end) in code points, by kind as in KINDS, then start; linear in the text's length."""
    out: list[tuple[str, int, int]] = []
    if not text:
        return out
    if "@" in text:
        done, at = 0, text.find("@")
        while at >= 0:
            start = at
            while start > done and text[start - 1] in _LOCAL:
                start -= 1
            m = _DOMAIN.match(text, at + 1) if start < at else None
            if m:
                out.append(("email", start, m.end()))
            done = m.end() if m else at + 1
            at = text.find("@", done)
    if not _DIGITS.search(text):
        return out
    if "." in text:
        out += [("ip", m.start(), m.end()) for m in _IP.finditer(text) if all(len(p.lstrip("0")) <= 3 and int(p[-3:]) <= 255 for p in m[0].split("."))]
    for m in _CARD.finditer(text):
        if m.end() - m.start() >= 13 and 13 <= len(digits := _NOT_DIGIT.sub("", m[0])) <= 19 and luhn(digits):
            out.append(("card", m.start(), m.end()))
    if "+" in text:
        out += [("phone", m.start(), m.end()) for m in _PHONE.finditer(text) if 9 <= len(_NOT_DIGIT.sub("", m[0])) <= 15]
    return out


class Contexts:
    """The patterns before positions of one text; asked from left to right, they read it once."""

    def __init__(self, text: str):
        self.text, self.words = text, [m.span() for m in _WORD.finditer(text)]
        self.starts, self.held, self.glued = [s for s, _ in self.words], {-1: "^", -2: "^"}, 0

    @staticmethod
    def plain(word: str) -> str:
        word = _DIGITS.sub("0", word.lower())
        return word if len(word) <= LONG else hashlib.md5(word.encode()).hexdigest() + word[-2:]

    def word(self, i: int) -> str:
        if i not in self.held:
            self.held[i] = self.plain(self.text[slice(*self.words[i])])
        return self.held[i]

    def before(self, start: int, end: int) -> list[str]:
        """Of a span: its last two words, then the wildcard if an operator ends them. What an earlier span of the same word
        left is its own part of it. A text's start counts as a word; alone it is no pattern."""
        i = bisect_right(self.starts, start) - 1
        begin = max(self.words[i][0], self.glued)
        own = [self.plain(self.text[begin:start])] if begin < start else []
        self.glued = max(self.glued, end)
        last = [*own, self.word(i - 1)] if own else [self.word(i - 1), self.word(max(i - 2, -2))]
        out = [] if last == ["^", "^"] else [" ".join(reversed(last))]
        mark = (last[0].rstrip(_QUOTES) or last[1].rstrip(_QUOTES))[-1:]
        return [*out, f"* {mark}"] if mark and mark in "=:#" else out


def context(text: str, start: int) -> str:
    """The two words before a position, lower case, digits as 0; long ones as a hash."""
    return next((p for p in Contexts(text).before(start, start + 1) if not p.startswith("* ")), "^ ^")


def identifiers(text: str | None, taken: list[tuple[str, int, int]]) -> list[tuple[int, int]]:
    """Identifier-like tokens that no base span touches."""
    out: list[tuple[int, int]] = []
    if not text:
        return out
    held: list[list[int]] = []  # what base spans cover, as disjoint runs
    for s, e in sorted((s, e) for _, s, e in taken):
        if held and s <= held[-1][1]:
            held[-1][1] = max(held[-1][1], e)
        else:
            held.append([s, e])
    i, done = 0, 0
    for m in _DIGITS.finditer(text):
        if m.start() < done:
            continue
        start = m.start()
        while start > done and text[start - 1] in _TOKEN_SET:
            start -= 1
        done = end = _TOKEN.match(text, m.start()).end()
        if end - start < ID_LENGTH or sum(map(str.isdigit, text[start:end])) < ID_DIGITS:
            continue
        while i < len(held) and held[i][1] <= start:
            i += 1
        if i == len(held) or held[i][0] >= end:
            out.append((start, end))
    return out


def is_key(token: str) -> bool:
    return len(token) >= KEY_LENGTH and not token.isdigit() and any(map(str.isalpha, token))


def entities(text: str | None) -> list[tuple[list[str], str, int, int, int]]:
    """(patterns, token, role, start, end) of all base spans and identifier-like tokens, from left to right. role: 2 for a
    card, 1 for a key, 0 for an unseen identifier, -1 for an entity of another kind."""
    base = base_spans(text)
    spans = [(s, e, 2 if k == "card" else -1) for k, s, e in base] + [(s, e, 1 if is_key(text[s:e]) else 0) for s, e in identifiers(text, base)]
    if not spans:
        return []
    near = Contexts(text)
    return [(near.before(s, e), text[s:e].lower(), role, s, e) for s, e, role in sorted(spans)]


def edges(docs: DataFrame) -> DataFrame:
    """(pattern, instance, role): all base spans and all identifier-like tokens of all texts."""
    def make():
        def work(b):
            out: dict[str, list] = {"pattern": [], "instance": [], "role": []}
            for t in b["text"]:
                for patterns, token, role, _, _ in entities(t):
                    instance = hashlib.md5(token.encode()).digest()
                    for p in patterns:
                        out["pattern"].append(p)
                        out["instance"].append(instance)
                        out["role"].append(role)
            return out

        return work

    return text_pass(docs, ["text"], "pattern string, instance binary, role int", make)


def learn(docs: DataFrame, rounds: int = 3, confident: float = 0.8, support: int = 5) -> DataFrame:
    """(pattern, confidence, support) of accepted patterns; only those that some identifier follows are of use and kept."""
    keep = Scratch(docs.sparkSession, "pii")
    graph = keep.keep(edges(docs).groupBy("pattern", "instance").agg(F.max("role").alias("role"), F.max(F.col("role").isin(0, 1)).alias("open")))
    useful = graph.where("open").select("pattern").distinct()
    graph = keep.keep(graph.join(useful, "pattern", "left_semi"))
    score = graph.groupBy("instance").agg(F.max("role").alias("role")).select("instance", (F.col("role") > 0).cast("double").alias("c"), "role")
    for i in range(rounds):
        scored = graph.select("pattern", "instance").join(score, "instance")
        patterns = scored.groupBy("pattern").agg(F.avg("c").alias("confidence"), F.sum((F.col("c") >= confident).cast("int")).alias("support"))
        patterns = keep.keep(patterns)
        strong = patterns.where(F.col("support") >= support)
        either = graph.select("pattern", "instance").join(strong, "pattern").groupBy("instance").agg((1 - F.exp(F.sum(F.ln(F.greatest(1 - F.col("confidence"), F.lit(1e-9)))))).alias("either"))
        if i + 1 < rounds:
            score = score.join(either, "instance", "left").select("instance", F.when(F.col("role") == 0, F.coalesce("either", F.lit(0.0))).otherwise(F.col("c")).alias("c"), "role")
            score = keep.keep(score)
    out = keep.keep(patterns.where((F.col("confidence") >= confident) & (F.col("support") >= support)))
    keep.drop(*range(1, keep.n))
    return out


SPANS = "array<struct<kind:string,start:long,end:long>>"


def _key(text):
    return F.md5(F.coalesce(text, F.lit("")).cast("binary"))


def found_in(docs: DataFrame, patterns: DataFrame) -> DataFrame:
    """(text_key, found): the identifiers that follow an accepted pattern, for each distinct text that has some."""
    def make():
        def work(b):
            out: dict[str, list] = {"text_key": [], "start": [], "end": [], "patterns": []}
            for t in b["text"]:
                own = [x for x in entities(t) if x[2] in (0, 1) and x[0]]
                key = hashlib.md5(t.encode()).hexdigest() if own else None
                for near, _, _, s, e in own:
                    for k, v in zip(out, (key, s, e, near), strict=True):
                        out[k].append(v)
            return out

        return work

    near = text_pass(docs, ["text"], "text_key string, start long, end long, patterns array<string>", make)
    names = patterns.select("pattern").distinct()
    if names.limit(PATTERNS_AT_ONCE + 1).count() <= PATTERNS_AT_ONCE:
        names = F.broadcast(names)
    hit = near.select("text_key", "start", "end", F.explode("patterns").alias("pattern")).join(names, "pattern", "left_semi").select("text_key", "start", "end").distinct()
    return hit.groupBy("text_key").agg(F.array_sort(F.collect_list(F.struct(F.lit("id").alias("kind"), "start", "end"))).alias("found"))


def _with_found(docs: DataFrame, text: str, patterns: DataFrame | None) -> DataFrame:
    """docs with one column more, `found` (null: none)."""
    if patterns is None or patterns.isEmpty():
        return docs.withColumn("found", F.lit(None).cast(SPANS))
    found = found_in(docs.select(F.col(text).alias("text")), patterns)
    return docs.withColumn("text_key", _key(F.col(text))).join(found, "text_key", "left").drop("text_key")


def spans(docs: DataFrame, patterns: DataFrame | None, extra: tuple[str, ...] = ("doc_id",)) -> DataFrame:
    """The columns `extra`, text, base and found: arrays of (kind, start, end)."""
    names = list(dict.fromkeys((*extra, "text")))
    inner = [f"c{i}" for i in range(len(names))]
    text = inner[names.index("text")]
    rows = docs.select(*[F.col(f"`{n}`").alias(c) for n, c in zip(names, inner, strict=True)])
    types = dict(rows.dtypes)

    def make():
        def work(b):
            return b | {"base": [[{"kind": k, "start": s, "end": e} for k, s, e in base_spans(t)] for t in b[text]], "found": [x or [] for x in b["found"]]}

        return work

    out = text_pass(_with_found(rows, text, patterns), [*inner, "found"], ", ".join(f"{c} {types[c]}" for c in inner) + f", base {SPANS}, found {SPANS}", make)
    return out.toDF(*names, "base", "found")


def report(docs: DataFrame, patterns: DataFrame | None) -> DataFrame:
    """doc_id, counts of base spans by kind, base_sha256, spans (base ones, then found ones)."""
    text = lambda c: F.array_join(F.transform(c, lambda s: F.concat_ws(":", s["kind"], s["start"], s["end"])), ",")
    out = spans(docs, patterns)
    count = lambda kind: F.size(F.filter("base", lambda s: s["kind"] == kind)).cast("long").alias(f"n_{kind}")
    return out.select("doc_id", *map(count, KINDS), F.sha2(text(F.col("base")), 256).alias("base_sha256"), text(F.concat("base", "found")).alias("spans"))


def redacted(text: str | None, found: list[tuple[str, int, int]]) -> str | None:
    """The text with each span replaced by its kind in brackets; of overlapping spans the earlier, then the longer, goes first."""
    if not text or not found:
        return text
    out, at = [], 0
    for kind, s, e in sorted(found, key=lambda x: (x[1], -x[2])):
        if s >= at:
            out += [text[at:s], f"[{kind.upper()}]"]
        at = max(at, e)
    return "".join([*out, text[at:]])


def redact(docs: DataFrame, patterns: DataFrame | None) -> DataFrame:
    """docs with every span replaced in text, and n_chars, where there is one, counted anew; other columns stay."""
    names = docs.columns
    inner = [f"c{i}" for i in range(len(names))]
    text, size = inner[names.index("text")], inner[names.index("n_chars")] if "n_chars" in names else None
    rows = docs.toDF(*inner)

    def make():
        def work(b):
            done = [redacted(t, base_spans(t) + [(x["kind"], x["start"], x["end"]) for x in f or []]) for t, f in zip(b[text], b["found"], strict=True)]
            return b | {text: done} | ({size: [len(t) if t is not None else n for t, n in zip(done, b[size], strict=True)]} if size else {})

        return work

    schema = ", ".join(f"{c} {t}" for c, t in rows.dtypes)
    return text_pass(_with_found(rows, text, patterns), [*inner, "found"], schema, make).toDF(*names)
