"""MinHash near-dedup by min-max hashing.

Each permutation of the shingle set yields two signature values, its minimum and its maximum, so half as many hash
evaluations fill as many band rows; both agree between two sets with probability equal to their Jaccard similarity.
Bands of ROWS values propose links, every one of which is confirmed on the full sets of shingle hashes.

Equal sets are one class from the start, so copies are never paired. In a bucket the members are first compared with
its most central class, the one with most bucket fellows in all. Then only what the links so far leave in different
components is compared: in each bucket, the members outside its largest component with all others, in blocks of BLOCK
sets of 16-bit hashes, whose matches can only overstate an intersection; what may still reach the threshold is
confirmed on the full sets. So no candidate is dropped, and rows are not multiplied by pairs.

With ROWS = 5 and BANDS = 24, a pair at similarity 0.8 shares no band with probability 7e-5, at 0.9 with 1e-9. Of the
first comparisons, those whose signatures agree in fewer than 0.6 of their values are not read in full: at similarity
0.8 that is 5 standard deviations off.

Null and empty texts, and rows whose id is null, have no class and link with nothing: they are their own component and
kept. Rows that repeat an id are taken to repeat its text and share its component. Ties are resolved by the smallest id. An empty table gives no rows.
"""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from placematch.llm.common import Scratch, let_go, text_pass
from placematch.llm.components import components
from placematch.llm.shingles import clear_words, mix, shingle_set

ROWS, BANDS = 5, 24
BLOCK = 64
AGREE = 0.6


def permutations(n: int, seed: int = 11) -> tuple[np.ndarray, np.ndarray]:
    r = np.random.default_rng(seed)
    return r.integers(0, 2**63, n, np.uint64) * np.uint64(2) + np.uint64(1), r.integers(0, 2**63, n, np.uint64)


def min_max(hashes: np.ndarray, a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Minimum and maximum of each permutation: 2 x len(a) values."""
    low, high = np.full(len(a), 2**64 - 1, np.uint64), np.zeros(len(a), np.uint64)
    for at in range(0, len(hashes), 2048):
        x = hashes[at : at + 2048] * a[:, None] + b[:, None]
        np.minimum(low, x.min(1), out=low)
        np.maximum(high, x.max(1), out=high)
    return np.concatenate([low, high])


def bands(signature: np.ndarray, rows: int, count: int) -> np.ndarray:
    """One 64-bit key per band; the band's number is part of the key."""
    out = np.arange(1, count + 1, dtype=np.uint64)
    grid = signature[: rows * count].reshape(rows, count)
    for r in grid:
        out = mix(out * np.uint64(0x9E3779B97F4A7C15) + r)
    return out.view(np.int64)


def signatures(docs: DataFrame, size: int, rows: int = ROWS, count: int = BANDS) -> DataFrame:
    """(doc_id, n_shingles, set_hash, keys, low): set_hash is 128 bits of the sorted set; keys is empty for empty sets; low
    has 16 bits of each signature value."""
    n = -(-rows * count // 2)

    def make():
        import hashlib

        a, b = permutations(n)

        def work(batch):
            out = {"doc_id": batch["doc_id"], "n_shingles": [], "set_hash": [], "keys": [], "low": []}
            for t in batch["text"]:
                own = shingle_set(t, size)
                out["n_shingles"].append(len(own))
                out["set_hash"].append(hashlib.md5(own.tobytes()).digest())
                sig = min_max(own, a, b)
                out["keys"].append(bands(sig, rows, count) if len(own) else [])
                out["low"].append(mix(sig).astype("<u2").tobytes())
            return out

        return work

    return text_pass(docs, ["doc_id", "text"], "doc_id long, n_shingles long, set_hash binary, keys array<long>, low binary", make, memo=("words", clear_words))


def confirmed(pairs: DataFrame, sets: DataFrame, percent: int) -> DataFrame:
    """Pairs (a, b) whose sets have 100 * intersection >= percent * union."""
    both = (pairs.join(sets.withColumnsRenamed({"node": "b", "own": "sb"}), "b")
            .join(sets.withColumnsRenamed({"node": "a", "own": "sa"}), "a"))

    def make():
        held = [None, None]

        def work(batch):
            ok = []
            for a, sa, sb in zip(batch["a"], batch["sa"], batch["sb"], strict=True):
                if held[0] != a:
                    held[:] = a, np.frombuffer(sa, np.uint64)
                x, y = held[1], np.frombuffer(sb, np.uint64)
                at = np.searchsorted(x, y)
                inter = int((x[np.minimum(at, len(x) - 1)] == y).sum()) if len(x) else 0
                ok.append(100 * inter >= percent * (len(x) + len(y) - inter))
            return {"a": batch["a"], "b": batch["b"], "ok": ok}

        return work

    return text_pass(both, ["a", "b", "sa", "sb"], "a long, b long, ok boolean", make).where("ok").select("a", "b")


def alike(pairs: DataFrame, sigs: DataFrame) -> DataFrame:
    """Pairs (a, b) whose signatures agree in AGREE of their values or more."""
    both = pairs.join(sigs.withColumnsRenamed({"node": "b", "low": "lb"}), "b").join(sigs.withColumnsRenamed({"node": "a", "low": "la"}), "a")

    def work(batch):
        n = len(batch["a"])
        x, y = (np.frombuffer(b"".join(batch[c]), "<u2").reshape(n, -1) if n else np.zeros((0, 1)) for c in ("la", "lb"))
        return {"a": batch["a"], "b": batch["b"], "ok": (x == y).mean(1) >= AGREE}

    return text_pass(both, ["a", "b", "la", "lb"], "a long, b long, ok boolean", lambda: work).where("ok").select("a", "b")


def across(xs: list[dict], ys: list[dict], percent: int) -> list[tuple[int, int]]:
    """Pairs of different components of two blocks that may reach the threshold by their 16-bit hashes: the count of
    one set's elements whose hash the other has is never below the intersection."""
    rows = [np.frombuffer(r["small"], "<u2") for r in (*xs, *ys)]
    values, at = np.unique(np.concatenate(rows), return_inverse=True)
    grid = np.zeros((len(rows), len(values)), np.float32)
    np.add.at(grid, (np.repeat(np.arange(len(rows)), [len(r) for r in rows]), at), 1)
    n = len(xs)
    most = np.minimum(grid[:n] @ (grid[n:] > 0).T, (grid[:n] > 0).astype(np.float32) @ grid[n:].T)
    size = np.array([len(r) for r in rows], float)
    part = np.array([r["component"] for r in (*xs, *ys)])
    may = ((100 + percent) * most >= percent * (size[:n, None] + size[None, n:]) - 0.5) & (part[:n, None] != part[None, n:])
    return [(xs[i]["node"], ys[j]["node"]) for i, j in zip(*np.nonzero(may), strict=True)]


def rest(buckets: DataFrame, labels: DataFrame, small: DataFrame, percent: int, keep: Scratch) -> DataFrame:
    """(a, b): candidate pairs of buckets that hold several components, so far not linked, by blocks."""
    placed = buckets.select("key", "node").join(labels, "node", "left").withColumn("component", F.coalesce("component", "node"))
    sizes = placed.groupBy("key", "component").agg(F.count("*").alias("size"))
    mixed = (sizes.groupBy("key").agg(F.count("*").alias("parts"), F.sum("size").alias("all"), F.max(F.struct("size", "component")).alias("most"))
             .where("parts > 1").select("key", "all", F.col("most.component").alias("largest"), F.col("most.size").alias("size")))
    slot = lambda n: F.pmod(F.xxhash64("node"), F.ceil(n / BLOCK)).cast("int")
    placed = placed.join(mixed, "key").join(small, "node")
    rows = F.collect_list(F.struct("node", "component", "small")).alias("rows")
    whole = keep.keep(placed.groupBy("key", slot(F.col("all")).alias("slot"), F.ceil(F.col("all") / BLOCK).alias("slots")).agg(rows))
    outside = placed.where("component <> largest").groupBy("key", slot(F.col("all") - F.col("size")).alias("own")).agg(rows.alias("out"))
    # One row per pair of blocks; a pair of nodes met in several bands is confirmed once.
    pairs = outside.join(whole, "key")

    def work(batch):
        found = [p for out, rows in zip(batch["out"], batch["rows"], strict=True) for p in across(out, rows, percent)]
        return {"a": [min(p) for p in found], "b": [max(p) for p in found]}

    return text_pass(pairs, ["out", "rows"], "a long, b long", lambda: work).distinct()


def link(docs: DataFrame, size: int = 5, percent: int = 80, rows: int = ROWS, count: int = BANDS) -> DataFrame:
    """One row per input row: doc_id, n_shingles, component_id, kept."""
    keep = Scratch(docs.sparkSession, "minmax")
    sig = keep.keep(signatures(docs, size, rows, count))
    classes = keep.keep(sig.where("n_shingles > 0 and doc_id is not null").groupBy("n_shingles", "set_hash").agg(F.min("doc_id").alias("node"), F.first("keys").alias("keys"), F.first("low").alias("low")))
    # The bands' keys and the signatures are most of both tables: each is held only until it has been used.
    sig = keep.keep(sig.select("doc_id", "n_shingles", "set_hash"))
    keep.drop(1)
    member = classes.select("node", F.col("n_shingles").alias("n"), F.explode("keys").alias("key"))
    buckets = keep.keep(member.join(member.groupBy("key").agg(F.count("*").alias("m")).where("m > 1"), "key"))
    names, low = keep.keep(classes.select("n_shingles", "set_hash", "node")), keep.keep(classes.select("node", "low"))
    keep.drop(2)
    long_lived = {3, keep.n - 1}

    # The sets of the classes that share a bucket, read once.
    needed = buckets.groupBy("node").agg((F.sum("m") - F.count("*")).alias("fellows"))
    texts = docs.select(F.col("doc_id").alias("node"), "text").join(needed.select("node"), "node", "left_semi")
    sets = keep.keep(text_pass(texts, ["node", "text"], "node long, own binary", lambda: lambda b: {"node": b["node"], "own": [shingle_set(t, size).tobytes() for t in b["text"]]}, memo=("words", clear_words)))
    if not sig.groupBy("doc_id").count().where("doc_id is not null and count > 1").isEmpty():
        sets = keep.keep(sets.dropDuplicates(["node"]))
    let_go(docs.sparkSession)

    central = buckets.join(needed, "node").groupBy("key").agg(F.max(F.struct("fellows", -F.col("node"), "node", "n")).alias("hub")).select("key", F.col("hub.node").alias("hub"), F.col("hub.n").alias("n_hub"))
    star = buckets.join(central, "key").where((F.col("node") != F.col("hub")) & (F.least("n", "n_hub") * 100 >= F.greatest("n", "n_hub") * percent))
    star = star.select(F.least("node", "hub").alias("a"), F.greatest("node", "hub").alias("b")).distinct()
    found = keep.keep(confirmed(keep.keep(alike(star, low)), sets, percent))
    keep.drop(max(long_lived) + 1)
    let_go(docs.sparkSession)
    small = text_pass(sets, ["node", "own"], "node long, small binary", lambda: lambda b: {"node": b["node"], "small": [np.frombuffer(x, "<u8").astype("<u2").tobytes() for x in b["own"]]})
    more = keep.keep(rest(buckets, components(found, keep), small, percent, keep))
    labels = components(found.unionByName(confirmed(more, sets, percent)), keep)
    keep.drop(*(set(range(1, keep.n)) - long_lived))  # all but the sets' hashes, the classes and the last table of components
    let_go(docs.sparkSession)
    of_class = names.select("n_shingles", "set_hash", F.col("node").alias("own")).join(labels.withColumnRenamed("node", "own"), "own", "left").select("n_shingles", "set_hash", F.coalesce("component", "own").alias("component"))
    out = sig.select("doc_id", "n_shingles", "set_hash").join(of_class, ["n_shingles", "set_hash"], "left")
    out = out.withColumn("component_id", F.when((F.col("n_shingles") > 0) & F.col("doc_id").isNotNull(), F.col("component")).otherwise(F.col("doc_id")))
    return out.select("doc_id", "n_shingles", "component_id", F.col("doc_id").eqNullSafe(F.col("component_id")).alias("kept"))


def keep_one(docs: DataFrame, **options) -> DataFrame:
    """The rows of docs whose id is the smallest of its component, and those without an id. Rows that repeat an id
    stay with it."""
    kept = link(docs, **options).where("kept").select("doc_id").distinct()
    return docs.where("doc_id is not null").join(kept, "doc_id", "left_semi").select(*[F.col(f"`{c}`") for c in docs.columns]).union(docs.where("doc_id is null"))
