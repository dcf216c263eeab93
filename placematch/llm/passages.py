"""Substring dedup by compact windows.

A text is a sequence of shingles of SHINGLE words. Under one hash function, every subsequence of at least `min_words`
words has its smallest hash at some position; the Cartesian tree over the hashes groups all subsequences that share
that position into one compact window (l, c, r): those that start in l..c and end in c..r. About 2n/t windows of width
t or more cover all subsequences of a text with n shingles, t being the shingles of a shortest passage.

Windows of all texts that share a hash function and a smallest hash are joined to the first document of their key, and
to the first of those that also share the far part of the half passage after or before the position: an exact passage
holds one of the two whole, so it finds its own kind among windows that share a common word run only. An interval join across hash
functions keeps rectangles (window of one text x window of the other) that overlap rectangles of `enough` hash functions.
Then the words of both texts are read: maximal stretches in which every run of t shingles is found in the other text but
for a tenth, with Jaccard similarity of their shingle sets confirmed to be at least `percent`, are near-duplicate passages.

A window whose position lies in no confirmed passage of its document is open: it is then compared with those of all
earlier documents that share its key and one of those far parts, if they are few, else with those beside it in the order
of the other far part, and what they meet in is read too. What is then still open in a large group is met exactly: a
passage needs a run of t shingles of which all but t // 9 are in the other text, so the other text holds one at least of
the t // 9 + 1 rarest of each run; the documents of large groups are joined by these. Texts that are equal are one there.
What is not tried are pairs whose edits hit the far parts of all windows they share. The README has the recall against
brute force.

Null and empty texts, texts of fewer than min_words words, and rows whose id is null have no passages. Rows that repeat
an id are one document. Ties: the smallest id keeps a passage. An empty table gives no rows.
"""

from __future__ import annotations

import re
import zlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from placematch.llm.common import Scratch, let_go, text_pass
from placematch.llm.components import components
from placematch.llm.shingles import mix, shingles_of_texts, words

SHINGLE, HASHES, ENOUGH, MIN_WORDS, PERCENT = 5, 4, 2, 50, 80
FUNCTIONS = 8  # room for hash functions in a key's low bits
SMALL = 64  # windows of one key and run that are all compared with each other
NEAR = 4  # in larger groups: windows before and after it, in the order of the other run, that a window is compared with
BUCKETS = 1 << 20  # shingles are counted by so many hash values, to tell rare ones from common ones
WHOLE = 2**31 - 2
PASSES = 4  # keys are joined in so many passes, so that the disk holds the shuffle files of one
_WORD = re.compile(r"[^\x20\x09-\x0D]+")
PASSAGE = "doc_id long, start_word long, end_word long, keeper_id long, keeper_start long, keeper_end long, similarity double"


def sliding_min(x: np.ndarray, t: int) -> np.ndarray:
    """Minimum of every run of t values, by prefix and suffix minima of blocks of t."""
    n = len(x)
    blocks = -(-n // t)
    grid = np.full(blocks * t, np.iinfo(x.dtype).max, x.dtype)
    grid[:n] = x
    grid = grid.reshape(blocks, t)
    before = np.minimum.accumulate(grid, 1).ravel()
    after = np.minimum.accumulate(grid[:, ::-1], 1)[:, ::-1].ravel()
    return np.minimum(after[: n - t + 1], before[t - 1 : n])


def compact_windows(hashes: np.ndarray, t: int, ends: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(l, c, r) of all compact windows of width t or more. Hashes are compared by their bits above those that number
    the positions, and equal ones by position, the leftmost being smallest. ends: where sequences that lie one after
    another begin, and the end; between two of them stands a value below all hashes, so that no window spans them.

    A position heads such a window exactly if it is the smallest of some run of t, and its nearest smaller neighbours
    head such windows themselves; so the tree is built over those positions alone."""
    ends = np.array([0, len(hashes)]) if ends is None else ends
    gaps = len(ends) - 2  # between sequences
    n = len(hashes) + gaps
    if n < t:
        return (np.zeros(0, np.int64),) * 3
    bits = np.uint64(n.bit_length())
    ranks = np.maximum(hashes >> bits, np.uint64(1))
    if gaps:
        which = np.repeat(np.arange(gaps + 1), np.diff(ends))
        place = np.arange(len(hashes)) + which
        order = np.arange(n, dtype=np.uint64)
        order[place] |= ranks << bits
    else:
        order = ranks << bits | np.arange(n, dtype=np.uint64)
    heads = sliding_min(order, t)
    heads = heads[np.r_[True, heads[1:] != heads[:-1]]]  # a head's runs are adjacent
    c = (heads & ((np.uint64(1) << bits) - np.uint64(1))).astype(np.int64)
    m, values = len(c), heads.tolist()
    left, right, stack = [-1] * m, [m] * m, []
    for i, v in enumerate(values):
        while stack and values[stack[-1]] > v:
            right[stack.pop()] = i
        if stack:
            left[i] = stack[-1]
        stack.append(i)
    bounded = np.r_[c, n, -1]
    left, right = bounded[np.array(left)] + 1, bounded[np.array(right)] - 1
    if not gaps:
        return left, c, right
    real = heads >> bits > 0
    left, c, right = left[real], c[real], right[real]
    begins = ends[:-1] + np.arange(gaps + 1)  # of each sequence among values and gaps
    here = np.searchsorted(begins, c, "right") - 1
    # Sequences shorter than t beside a gap: a gap may not be a head there, so cut windows at their own sequence.
    left, right = np.maximum(left, begins[here]), np.minimum(right, begins[here] + np.diff(ends)[here] - 1)
    wide = right - left + 1 >= t
    left, c, right, here = left[wide], c[wide], right[wide], here[wide]
    return left - here, c - here, right - here


def repeats(s: np.ndarray, ends: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray]:
    """[start, end) of the maximal runs of one shingle, a word said again and again. ends: as in compact_windows."""
    new = np.r_[True, s[1:] != s[:-1]] if len(s) else np.zeros(0, bool)
    if ends is not None:
        new[ends[ends < len(s)]] = True
    start = np.flatnonzero(new)
    return start, np.r_[start[1:], len(s)].astype(np.int64)


def tied(left: np.ndarray, c: np.ndarray, right: np.ndarray, start: np.ndarray, end: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Windows with those of one run of a shingle as one, l and r being those of the first: it covers all of them, and all
    end together. It stands at the first position of the run and at the last, so that what goes before the run and what
    follows it are both seen. start, end: of repeats()."""
    run = np.searchsorted(start, c, "right") - 1
    first = c == start[run]  # it heads a window if any of its run does, being widest
    left, c, right, last = left[first], c[first], right[first], end[run[first]] - 1
    more = last > c
    return np.r_[left, left[more]], np.r_[c, last[more]], np.r_[right, right[more]]


def windows(docs: DataFrame, shingle: int, t: int, hashes: int) -> DataFrame:
    """(key, doc_id, l, c, r, halves, part): key is the smallest hash, at c, with the number of its function in the low bits;
    halves holds 16 bits each of the far parts of the half passages that start and end at its position, so that an edit
    beside the position leaves them alike; part deals keys to passes. A shingle said t times or more in a row, which is a
    passage by itself, has one more row with a key of its own."""
    half = t // 2
    near = half // 2 + 1
    low = np.uint64(FUNCTIONS - 1)

    def make():
        r = np.random.default_rng(23)
        a = r.integers(0, 2**63, hashes, np.uint64) * np.uint64(2) + np.uint64(1)
        names = ("key", "doc_id", "l", "c", "r", "halves", "part")
        out: list[list[np.ndarray]] = [[] for _ in names]

        def work(b):
            s, ends = shingles_of_texts([t.encode() for t in b["text"]], shingle)
            docs = np.array(b["doc_id"], np.int64)
            total = np.r_[np.zeros(1, np.uint64), np.cumsum(mix(s))]
            start, stop = repeats(s, ends)
            alone = start[stop - start >= t]
            for fn in range(hashes):
                h = mix(s * a[fn])
                left, c, right = tied(*compact_windows(h, t, ends), start, stop)
                own = np.flatnonzero(np.isin(c, alone))
                left, c, right = np.r_[left, left[own]], np.r_[c, c[own]], np.r_[right, right[own]]
                value = h[c]
                value[len(c) - len(own) :] = mix(value[len(c) - len(own) :] + np.uint64(1))
                at = np.searchsorted(ends, c, "right") - 1
                begin, end = ends[at], ends[at + 1]
                key = (value & ~low | np.uint64(fn)).view(np.int64)
                after = (total[np.minimum(c + half, end)] - total[np.minimum(c + near, end)]).view(np.int64) & 0xFFFF
                before = (total[np.maximum(c + 1 - near, begin)] - total[np.maximum(c + 1 - half, begin)]).view(np.int64) & 0xFFFF
                halves = after << 16 | before
                halves[len(c) - len(own) :] = 0  # what stands beside it does not matter
                parts = (key, docs[at], left - begin, c - begin, right - begin, halves, (key >> 20) % PASSES)
                for p, x in zip(out, parts, strict=True):
                    p.append(x)
            done = {k: pa.array(np.concatenate(p).astype(np.int64 if k in ("key", "doc_id") else np.int32)) for k, p in zip(names, out, strict=True)}
            for p in out:
                p.clear()
            return done

        return work

    return text_pass(docs.where("doc_id is not null and text is not null"), ["doc_id", "text"], "key long, doc_id long, l int, c int, r int, halves int, part int", make)


def overlapping(rect: np.ndarray, enough: int) -> list[tuple[int, int, int, int]]:
    """Regions (la, ra, lb, rb) merged from rectangles (fn, la, ra, lb, rb) that overlap, in both texts, rectangles of
    `enough` functions, their own included."""
    rect = rect[np.lexsort((rect[:, 4], rect[:, 3], rect[:, 0], rect[:, 2], rect[:, 1]))]
    fn, la, ra, lb, rb = rect.T
    kinds = [k for f in range(FUNCTIONS) if (k := fn == f).any()]
    good = []
    for at in range(0, len(rect), 256):
        i = slice(at, at + 256)
        meet = (la[i, None] <= ra) & (ra[i, None] >= la) & (lb[i, None] <= rb) & (rb[i, None] >= lb)
        good.append(sum(meet[:, k].any(1).astype(np.int8) for k in kinds) >= enough)
    out: list[list[int]] = []
    for _, la, ra, lb, rb in rect[np.concatenate(good)].tolist():
        for o in out[-4:]:
            if o[0] <= ra and o[1] >= la and o[2] <= rb and o[3] >= lb:
                o[:] = min(o[0], la), max(o[1], ra), min(o[2], lb), max(o[3], rb)
                break
        else:
            out.append([la, ra, lb, rb])
    return [tuple(o) for o in out]


def several(table: np.ndarray, ends: np.ndarray, enough: int) -> np.ndarray:
    """For each group of rectangles table[ends[i]:ends[i + 1]], whether one overlaps those of `enough` functions. Groups
    of equal small size are looked at together; large ones are all let through."""
    size = np.diff(ends)
    out = np.ones(len(size), bool)
    for n in range(1, 17):
        which = np.flatnonzero(size == n)
        for at in range(0, len(which), 4096):
            i = which[at : at + 4096]
            fn, la, ra, lb, rb = np.moveaxis(table[ends[i][:, None] + np.arange(n)], 2, 0)
            meet = (la[:, :, None] <= ra[:, None]) & (ra[:, :, None] >= la[:, None]) & (lb[:, :, None] <= rb[:, None]) & (rb[:, :, None] >= lb[:, None])
            kinds = sum((meet & (fn == f)[:, None]).any(2).astype(np.int8) for f in range(FUNCTIONS))
            out[i] = (kinds >= enough).any(1)
    return out


def stretches(found: np.ndarray, t: int) -> list[tuple[int, int]]:
    """Maximal [start, end) that begin and end at found shingles, are t or longer, and lie in runs of t of which at most
    a tenth is not found."""
    n = len(found)
    if n < t:
        return []
    total = np.r_[0, np.cumsum(found)]
    good = total[t:] - total[:-t] >= t - t // 9
    out = []
    edge = np.flatnonzero(np.diff(np.r_[0, good.view(np.int8), 0]))
    for s, e in zip(edge[::2].tolist(), (edge[1::2] + t - 1).tolist(), strict=True):
        if out and s <= out[-1][1]:
            out[-1] = (out[-1][0], e)
        else:
            out.append((s, e))
    trimmed = []
    for s, e in out:
        hit = np.flatnonzero(found[s:e])
        if len(hit) and hit[-1] - hit[0] + 1 >= t:
            trimmed.append((s + int(hit[0]), s + int(hit[-1]) + 1))
    return trimmed


def solid(found: np.ndarray, t: int) -> list[tuple[int, int]]:
    """Maximal [start, end) of t or more in which all is found."""
    edge = np.flatnonzero(np.diff(np.r_[0, found.view(np.int8), 0]))
    return [(s, e) for s, e in zip(edge[::2].tolist(), edge[1::2].tolist(), strict=True) if e - s >= t]


def passages_of(a: np.ndarray, part_of_b, regions, t: int, percent: int) -> list[tuple[int, int, int, int, float]]:
    """(b start, b end, a start, a end, similarity) in shingles, of confirmed near-duplicate passages. part_of_b(s, e)
    gives b's shingles s to e."""
    out = []
    for la, ra, lb, rb in regions:
        xa, xb = a[la : ra + 1], part_of_b(lb, rb + 1)
        names, ids = np.unique(np.concatenate([xa, xb]), return_inverse=True)
        xa, xb = ids[: len(xa)], ids[len(xa) :]

        def held(x, n=len(names)):
            table = np.zeros(n, bool)
            table[x] = True
            return table

        todo = stretches(held(xa)[xb], t)
        while todo:
            s, e = todo.pop()
            part = held(xb[s:e])
            there, best = part[xa], (0.0, 0, 0)
            for p, q in {*stretches(there, t), *solid(there, t)}:
                other = held(xa[p:q])
                best = max(best, (int((part & other).sum()) / int((part | other).sum()), p, q))
            if 100 * best[0] >= percent - 1e-9:
                out.append((lb + s, lb + e, la + best[1], la + best[2], best[0]))
            else:  # what is common whole may lie in a longer stretch that is not alike enough, and so may one shingle said again and again
                parts = {*solid(held(xa)[xb[s:e]], t), *[(x, y) for x, y in zip(*(z.tolist() for z in repeats(xb[s:e])), strict=True) if y - x >= t]}
                todo += [(s + x, s + y) for x, y in parts if y - x < e - s]
    return sorted(set(out))


def _first(rows: DataFrame, key: str, *values: str) -> DataFrame:
    """(key, low, low_<value>...): the first document of each key that several have, with values of one of its rows.
    Only numbers are aggregated, so Spark hashes and need not sort."""
    out = rows.groupBy(key).agg(F.min("doc_id").alias("low"), F.max("doc_id").alias("last"), F.count("*").alias("rows"), *[F.min_by(v, "doc_id").alias(f"low_{v}") for v in values])
    return out.where("low < last").drop("last")


def _lr():
    return F.shiftleft(F.col("l").cast("long"), 32).bitwiseOR(F.col("r").cast("long")).alias("lr")


def _fn():
    return F.col("key").bitwiseAND(FUNCTIONS - 1).cast("int").alias("fn")


def _runs():
    """(half, other): a window's key with the run of shingles after it, and with the one before it, each with the run on the
    other side."""
    after, before = F.shiftrightunsigned("halves", 16), F.col("halves").bitwiseAND(0xFFFF)
    return F.explode(F.array(F.struct(F.xxhash64("key", F.lit("after"), after).alias("half"), before.alias("other")), F.struct(F.xxhash64("key", F.lit("before"), before).alias("half"), after.alias("other")))).alias("run")


def _met(rows: DataFrame, keep: Scratch) -> tuple[DataFrame, DataFrame]:
    """((a, b, fn, a_lr, b_lr): windows (l and r in one number) of two documents that share a key; the smaller id is a.
    (half, other, fn, doc_id, c, lr, rows): windows that share a key and a run with another document, but not both runs
    with the first document of the key.) The tables of first documents are written before they are joined, so that both
    sides of each join are shuffled for it alone and Spark can split a key that very many windows share."""
    start = keep.n
    rows = rows.select("key", "doc_id", "c", _lr(), "halves")
    met = keep.keep(rows.join(keep.keep(_first(rows, "key", "lr", "halves")), "key").drop("rows"))
    # A row that has both runs in common with the first document has a whole passage in common with it.
    open_ = met.where("halves <> low_halves or doc_id = low")
    halves = open_.select(_runs(), _fn(), "doc_id", "c", "lr", F.col("low").alias("other_doc")).select("run.*", "fn", "doc_id", "c", "lr", "other_doc")
    left = keep.keep(halves.join(keep.keep(_first(halves, "half", "lr")), "half"))
    nearer = left.where("low < doc_id and low <> other_doc")
    columns = [F.col("low").alias("a"), F.col("doc_id").alias("b"), "fn", F.col("low_lr").alias("a_lr"), F.col("lr").alias("b_lr")]
    out = keep.keep(met.where("low < doc_id").withColumn("fn", _fn()).select(*columns).unionByName(nearer.select(*columns)))
    keep.drop(start + 1, start + 2, start + 3)
    let_go(rows.sparkSession)
    return out, left.select("half", "other", "fn", "doc_id", "c", "lr", "rows")


def _neighbours(rows: DataFrame, reach: int) -> DataFrame:
    """(a, b, fn, a_lr, b_lr) of rows at most `reach` places apart in the order of run, other run and document, of one run
    and two documents, where the later document's window is open. Ranges of the order are dealt out, so that a run of
    any number of rows is shared by many tasks; a range's first rows meet what their own task holds."""
    n = int(rows.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    names = ("half", "other", "doc_id", "fn", "lr", "todo")

    def run(batches):
        held = [np.zeros(0, np.int64)] * len(names)
        for batch in batches:
            now = [batch.column(i).to_numpy(zero_copy_only=False).astype(np.int64) for i in range(len(names))]
            half, _, doc, fn, lr, todo = at = [np.concatenate(x) for x in zip(held, now, strict=True)]
            old, out = len(held[0]), []
            for step in range(1, reach + 1):
                i, j = np.arange(max(0, old - step), len(half) - step), np.arange(max(step, old), len(half))
                ok = (half[i] == half[j]) & (doc[i] != doc[j])
                i, j = i[ok], j[ok]
                early, late = np.where(doc[i] < doc[j], i, j), np.where(doc[i] < doc[j], j, i)
                ok = todo[late] > 0
                out.append((doc[early[ok]], doc[late[ok]], fn[late[ok]], lr[early[ok]], lr[late[ok]]))
            held = [x[-reach:] for x in at]
            a, b, f, x, y = (np.concatenate(c) for c in zip(*out, strict=True))
            yield pa.RecordBatch.from_pydict({"a": pa.array(a), "b": pa.array(b), "fn": pa.array(f.astype(np.int32)), "a_lr": pa.array(x), "b_lr": pa.array(y)})

    ordered = rows.select("half", "other", "doc_id", "fn", "lr", F.col("todo").cast("int").alias("todo")).repartitionByRange(n, "half", "other", "doc_id").sortWithinPartitions("half", "other", "doc_id")
    return ordered.mapInArrow(run, "a long, b long, fn int, a_lr long, b_lr long")


def _rest(rows: DataFrame, found: DataFrame, shingle: int, enough: int, keep: Scratch) -> DataFrame:
    """(a, b, fn, a_lr, b_lr) for open windows: with all earlier documents that share their key and run, where at most SMALL
    windows do, else with those NEAR places before and after it in the order of the run on the other side; for pairs of
    documents that meet in windows of `enough` functions or more. rows: windows, or what _met leaves of them."""
    start = keep.n
    if "half" not in rows.columns:
        rows = rows.select(_runs(), _fn(), "doc_id", "c", _lr()).select("run.*", "fn", "doc_id", "c", "lr")
        rows = rows.join(_first(rows, "half").select("half", "rows"), "half")
    spans = found.groupBy("doc_id").agg(F.collect_set(F.struct(F.col("start_word").alias("s"), (F.col("end_word") - (shingle - 1)).alias("e"))).alias("spans"))
    todo = ~F.coalesce(F.exists("spans", lambda x: (x.s <= F.col("c")) & (F.col("c") < x.e)), F.lit(False))
    rows = keep.keep(rows.join(spans, "doc_id", "left").withColumn("todo", todo).drop("spans", "c"))
    live = keep.keep(rows.groupBy("half").agg(F.min("doc_id").alias("low"), F.max(F.when(F.col("todo"), F.col("doc_id"))).alias("last")).where("low < last").select("half"))
    rows = rows.join(live, "half", "left_semi")
    small, large = rows.where(F.col("rows") <= SMALL), rows.where(F.col("rows") > SMALL)
    met = small.where("todo").select("half", F.col("doc_id").alias("b"), "fn", F.col("lr").alias("b_lr")).join(small.select("half", F.col("doc_id").alias("a"), F.col("lr").alias("a_lr")), "half").where("a < b")
    out = met.select("a", "b", "fn", "a_lr", "b_lr").unionByName(_neighbours(large, NEAR))
    out = keep.keep(out.distinct())
    if enough > 1:
        several = out.groupBy("a", "b").agg(F.count_distinct("fn").alias("kinds")).where(F.col("kinds") >= enough)
        out = out.join(several.select("a", "b"), ["a", "b"], "left_semi")
    keep.drop(start + 1, start + 2)
    return out


def _rarest(s: np.ndarray, at: np.ndarray, t: int, often: np.ndarray) -> np.ndarray:
    """The distinct shingles that are among the t // 9 + 1 rarest of a run of t that holds one of the positions `at`: a text
    with all but t // 9 of a run has one of each run's. Rarer: by `often` at the high bits, then by value."""
    n = len(s)
    if n < t or not len(at):
        return np.zeros(0, np.uint64)
    starts = np.zeros(n - t + 2, np.int64)
    np.add.at(starts, np.maximum(at - t + 1, 0), 1)
    np.add.at(starts, np.minimum(at, n - t) + 1, -1)
    starts = np.flatnonzero(np.cumsum(starts)[:-1] > 0)
    rank = np.empty(n, np.int64)
    rank[np.lexsort((s, often[_bucket(s)]))] = np.arange(n)
    runs, chosen = np.lib.stride_tricks.sliding_window_view(rank, t), np.zeros(n, bool)
    for i in range(0, len(starts), 1024):
        part = starts[i : i + 1024]
        chosen[(np.argpartition(runs[part], t // 9, 1)[:, : t // 9 + 1] + part[:, None]).ravel()] = True
    return np.unique(s[chosen])


def _bucket(s: np.ndarray) -> np.ndarray:
    return (s >> np.uint64(64 - BUCKETS.bit_length() + 1)).astype(np.int64)


def _still_open(docs: DataFrame, wide: DataFrame, found: DataFrame, shingle: int, t: int, keep: Scratch) -> DataFrame | None:
    """(a, b, regions): all pairs of an open document and an earlier one of the large groups that can have a passage in
    common around an open window; None where nothing is open. wide: (half, doc_id, c) of the large groups' windows."""
    spans = found.groupBy("doc_id").agg(F.collect_set(F.struct(F.col("start_word").alias("s"), (F.col("end_word") - (shingle - 1)).alias("e"))).alias("spans"))
    todo = ~F.coalesce(F.exists("spans", lambda x: (x.s <= F.col("c")) & (F.col("c") < x.e)), F.lit(False))
    rows = keep.keep(wide.join(spans, "doc_id", "left").select("half", "doc_id", "c", todo.alias("todo")))
    live = rows.groupBy("half").agg(F.min("doc_id").alias("low"), F.max(F.when(F.col("todo"), F.col("doc_id"))).alias("last")).where("low < last").select("half")
    members = keep.keep(rows.join(live, "half", "left_semi").groupBy("doc_id").agg(F.collect_set(F.when(F.col("todo"), F.col("c"))).alias("at")))
    if members.isEmpty():
        return None
    texts = docs.where("doc_id is not null and text is not null").select("doc_id", "text").join(members, "doc_id").withColumn("same", F.sha2("text", 256))
    first = keep.keep(texts.groupBy("same").agg(F.min("doc_id").alias("rep"), F.collect_set(F.when(F.size("at") > 0, F.col("doc_id"))).alias("copies")))
    once = texts.join(first.select(F.col("rep").alias("doc_id"), "same"), ["doc_id", "same"], "left_semi")

    def count(batches):
        total = np.zeros(BUCKETS, np.int64)
        for batch in batches:
            s, ends = shingles_of_texts([text.encode() for text in batch.column(0).to_pylist()], shingle)
            every = [_bucket(np.unique(s[i:j])) for i, j in zip(ends[:-1], ends[1:], strict=True)]
            total += np.bincount(np.concatenate(every), minlength=BUCKETS)
        which = np.flatnonzero(total)
        yield pa.RecordBatch.from_pydict({"bucket": pa.array(which), "n": pa.array(total[which])})

    counted = once.select("text").mapInArrow(count, "bucket long, n long").groupBy("bucket").agg(F.sum("n").alias("n")).toArrow()
    often = np.zeros(BUCKETS, np.int32)
    often[counted["bucket"].to_numpy()] = np.minimum(counted["n"].to_numpy(), 2**31 - 1)

    def make():
        def work(batch):
            out = {"doc_id": [], "shingle": [], "asks": []}
            hashes, ends = shingles_of_texts([t.encode() for t in batch["text"]], shingle)
            for i, (doc, at) in enumerate(zip(batch["doc_id"], batch["at"], strict=True)):
                s = hashes[ends[i] : ends[i + 1]]
                every = np.unique(s)
                out["doc_id"].append(np.full(len(every), doc, np.int64))
                out["shingle"].append(every.view(np.int64))
                out["asks"].append(np.isin(every, _rarest(s, np.array(at, np.int64), t, often)))
            return {k: pa.array(np.concatenate(v)) for k, v in out.items()}

        return work

    held = keep.keep(text_pass(once, ["doc_id", "text", "at"], "doc_id long, shingle long, asks boolean", make))
    asked = held.where("asks").select("shingle", F.col("doc_id").alias("b"))
    met = asked.join(held.select("shingle", F.col("doc_id").alias("a")), "shingle").where("a < b").select("a", "b")
    copies = first.select(F.col("rep").alias("a"), F.explode("copies").alias("b")).where("a < b")
    whole = F.array(F.array(*[F.lit(x) for x in (0, WHOLE, 0, WHOLE)]))
    return keep.keep(met.unionByName(copies).distinct().select("a", "b", whole.alias("regions")))


def _sieved(pairs: DataFrame, enough: int) -> DataFrame:
    """(a, b, regions) of the pairs (a, b, fn, a_lr, b_lr) whose rectangles overlap those of `enough` functions."""
    kinds = F.expr("bit_count(bit_or(shiftleft(1, fn)))")
    pairs = pairs.groupBy("a", "b").agg(F.collect_list(F.struct("fn", "a_lr", "b_lr")).alias("rects"), kinds.alias("kinds"))
    pairs = pairs.where(F.col("kinds") >= enough).select("a", "b", "rects")

    def sieve(batches):
        for batch in batches:
            rects = batch.column(2)
            ends = np.r_[0, np.cumsum(rects.value_lengths().to_numpy(zero_copy_only=False))].astype(np.int64)
            flat = rects.flatten()
            fn, a_lr, b_lr = (flat.field(c).to_numpy(zero_copy_only=False).astype(np.int64) for c in ("fn", "a_lr", "b_lr"))
            table = np.stack([fn, a_lr >> 32, a_lr & 0xFFFFFFFF, b_lr >> 32, b_lr & 0xFFFFFFFF], 1)
            may = several(table, ends, enough)
            found = [overlapping(table[s:e], enough) if ok else [] for s, e, ok in zip(ends[:-1], ends[1:], may, strict=True)]
            kept = pa.array([bool(f) for f in found], pa.bool_())
            regions = pa.array([[list(x) for x in f] for f in found if f], pa.list_(pa.list_(pa.int32())))
            yield pa.RecordBatch.from_arrays([batch.column(0).filter(kept), batch.column(1).filter(kept), regions], names=["a", "b", "regions"])

    return pairs.mapInArrow(sieve, "a long, b long, regions array<array<int>>")


def _confirmed(docs: DataFrame, pairs: DataFrame, shingle: int, t: int, percent: int, keep: Scratch) -> DataFrame:
    """The near-duplicate passages of pairs (a, b, regions), by reading both texts."""
    needed = pairs.select(F.explode(F.array("a", "b")).alias("doc_id")).distinct()
    named = docs.where("doc_id is not null").select("doc_id", "text").join(needed, "doc_id", "left_semi")

    def make():
        return lambda batch: {"doc_id": batch["doc_id"], "own": [zlib.compress(b" ".join(words(t)), 1) for t in batch["text"]]}

    # Texts go to their pairs as compressed words, about a third of their shingles' size, and are hashed where pairs are read.
    named = keep.keep(text_pass(named, ["doc_id", "text"], "doc_id long, own binary", make))
    let_go(docs.sparkSession)
    once = named.groupBy("doc_id").agg(F.count("*").alias("n")).where("n > 1")
    if not once.isEmpty():  # rows that repeat an id: the first in order of their compressed words
        named = keep.keep(named.groupBy("doc_id").agg(F.min("own").alias("own")))
    both = (pairs.join(named.select(F.col("doc_id").alias("b"), F.col("own").alias("tb")), "b")
            .join(named.select(F.col("doc_id").alias("a"), F.col("own").alias("ta")), "a"))

    def confirm():
        def work(batch):
            out = {k: [] for k in ("doc_id", "start_word", "end_word", "keeper_id", "keeper_start", "keeper_end", "similarity")}
            at = {text: i for i, text in enumerate(dict.fromkeys(batch["ta"] + batch["tb"]))}
            hashes, ends = shingles_of_texts([zlib.decompress(text) for text in at], shingle)
            for a, b, ta, tb, regions in zip(*(batch[k] for k in ("a", "b", "ta", "tb", "regions")), strict=True):
                x, y = (hashes[ends[at[text]] : ends[at[text] + 1]] for text in (ta, tb))
                near = [(0, len(x), 0, len(x), 1.0)] if ta == tb and len(x) >= t else passages_of(x, lambda i, j, y=y: y[i:j], regions, t, percent)
                for s, e, p, q, sim in near:
                    for k, v in zip(out, (b, s, e + shingle - 1, a, p, q + shingle - 1, sim), strict=True):
                        out[k].append(v)
            return out

        return work

    return text_pass(both, ["a", "b", "ta", "tb", "regions"], PASSAGE, confirm)


def find(docs: DataFrame, shingle: int = SHINGLE, min_words: int = MIN_WORDS, hashes: int = HASHES, enough: int = ENOUGH, percent: int = PERCENT, keep: Scratch | None = None) -> DataFrame:
    """Near-duplicate passages: doc_id with word positions [start_word, end_word), and the document that keeps it. keep:
    where tables are written that may go once the result has been read."""
    spark = docs.sparkSession
    keep = keep or Scratch(spark, "passages")
    t = min_words - shingle + 1
    all_windows, parts = keep.keep(windows(docs, shingle, t, hashes), partition_by=["part"]), []
    for part in range(PASSES):
        parts.append(_met(all_windows.where(F.col("part") == part), keep))
    met, left = parts[0]
    for more, other in parts[1:]:
        met, left = met.unionByName(more), left.unionByName(other)
    used = keep.n
    pairs = keep.keep(_sieved(met, enough))
    keep.drop(1, *range(6, used + 1, 5))  # the windows and what they meet; not what _met leaves
    let_go(spark)
    begun = keep.n
    found = keep.keep(_confirmed(docs, pairs, shingle, t, percent, keep))
    keep.drop(*range(begun + 1, keep.n))
    let_go(spark)

    wide = keep.keep(left.where(F.col("rows") > SMALL).select("half", "doc_id", "c").distinct())
    begun = keep.n
    rest = keep.keep(_sieved(_rest(left, found, shingle, enough, keep), enough))
    keep.drop(*range(2, used + 1), *range(begun + 1, keep.n))
    let_go(spark)
    # A pair that is met again is read once more, with the regions of both times.
    both = rest.join(pairs.withColumnRenamed("regions", "before"), ["a", "b"], "left")
    both = keep.keep(both.select("a", "b", F.array_distinct(F.concat("regions", F.coalesce("before", F.array().cast("array<array<int>>")))).alias("regions")))
    found = _with(found, rest, _confirmed(docs, both, shingle, t, percent, keep))
    if wide.isEmpty():
        return found
    found = keep.keep(found)
    begun = keep.n
    last = _still_open(docs, wide, found, shingle, t, keep)
    if last is None:
        return found
    keep.drop(*range(begun + 1, keep.n))
    let_go(spark)
    return _with(found, last, _confirmed(docs, last, shingle, t, percent, keep))


def _with(found: DataFrame, pairs: DataFrame, more: DataFrame) -> DataFrame:
    """What was found, with `more` in place of what it says of the pairs."""
    return found.join(pairs.select(F.col("b").alias("doc_id"), F.col("a").alias("keeper_id")), ["doc_id", "keeper_id"], "left_anti").select(*more.columns).unionByName(more)


def maximal(found: DataFrame, keep: Scratch | None = None) -> DataFrame:
    """Of what find() gives: each passage of a document that lies in no other of that document (equal ones: by the smallest
    keeper), and of the rest one row for each two groups of documents that only the rest connects. So a document's rows
    grow with its length, not with the number of its copies; all its words are covered, and documents reach the same others."""
    keep = keep or Scratch(found.sparkSession, "maximal")
    order = Window.partitionBy("doc_id").orderBy("start_word", F.desc("end_word"), "keeper_id", "keeper_start", "keeper_end").rowsBetween(Window.unboundedPreceding, -1)
    rows = keep.keep(found.distinct().withColumn("inner", F.coalesce(F.max("end_word").over(order) >= F.col("end_word"), F.lit(False))))
    outer, inner = (rows.where(c).select(*found.columns) for c in ("not inner", "inner"))
    reach = components(outer.select("doc_id", "keeper_id").distinct(), keep, "doc_id", "keeper_id")
    for side in ("doc_id", "keeper_id"):
        inner = inner.join(reach.select(F.col("node").alias(side), F.col("component").alias(f"of_{side}")), side, "left").withColumn(f"of_{side}", F.coalesce(f"of_{side}", side))
    links = inner.where("of_doc_id <> of_keeper_id").groupBy(F.least("of_doc_id", "of_keeper_id"), F.greatest("of_doc_id", "of_keeper_id")).agg(F.min(F.struct(*found.columns)).alias("row"))
    return outer.unionByName(links.select("row.*"))


def cut(text: str | None, spans: list[tuple[int, int]]) -> str | None:
    """The text without the words in the spans [start, end) and the white space after them."""
    if not text or not spans:
        return text
    at = [m.span() for m in _WORD.finditer(text)]
    out, done = [], 0
    for s, e in sorted(spans):
        e = min(e, len(at))
        begin, end = at[s][0], at[e][0] if e < len(at) else len(text)
        if begin > done:
            out.append(text[done:begin])
        done = max(done, end)
    return "".join([*out, text[done:]])


def remove(docs: DataFrame, **options) -> DataFrame:
    """docs without passages that an earlier document keeps; n_chars, where there is one, counted anew. Documents of
    which nothing but white space is left go; other rows and columns stay."""
    keep, between = Scratch(docs.sparkSession, "removal"), Scratch(docs.sparkSession, "passages")
    found = keep.keep(find(docs, keep=between, **options).groupBy("doc_id").agg(F.collect_set(F.struct("start_word", "end_word")).alias("spans_")))
    between.drop()
    let_go(docs.sparkSession)
    names = docs.columns
    inner = [f"c{i}" for i in range(len(names))]  # whatever the columns are called
    at, text = (inner[names.index(c)] for c in ("doc_id", "text"))
    size = inner[names.index("n_chars")] if "n_chars" in names else None
    rows = docs.toDF(*inner)

    def make():
        def work(b):
            spans = [[(x["start_word"], x["end_word"]) for x in s or []] for s in b["spans_"]]
            left = [cut(t, s) for t, s in zip(b[text], spans, strict=True)]
            gone = [bool(s) and not t.strip() for t, s in zip(left, spans, strict=True)]
            more = {size: [len(t) if s else n for t, s, n in zip(left, spans, b[size], strict=True)]} if size else {}
            return b | {text: left, "gone_": gone} | more

        return work

    joined = rows.join(found.withColumnRenamed("doc_id", "own_"), F.col(at) == F.col("own_"), "left")
    schema = ", ".join(f"{c} {t}" for c, t in rows.dtypes) + ", gone_ boolean"
    return text_pass(joined, [*inner, "spans_"], schema, make).where("not gone_").drop("gone_").toDF(*names)
