"""Quality classifier: random Fourier features of document statistics, ridge by summed normal equations, isotonic scores.

Statistics are counted over each whole text in one pass over its bytes and words. They are standardised, mapped to
cos(w.x + b) features that approximate a Gaussian kernel whose width is a median distance, and fitted by ridge regression
from normal equations summed over partitions. Two folds score each other, and a monotone step curve through those
scores turns ridge values into probabilities.

Fitting reads at most SAMPLE labelled rows, those with the smallest hash of the id (a documented bound); scoring covers
all rows. The kernel's width comes from WIDTH_ROWS of those rows. Null texts count as empty; empty texts are scored like
others (all statistics 0). Ids or labels that are null are not learnt from; repeated label rows count as their smallest
label, rows that repeat an id as one (the smallest statistics). Without labelled rows the score is 0.5. Equal texts have
equal scores; an empty table gives no rows; extra columns are not read, or stay as they are.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from placematch.llm.common import Scratch, held_out, text_pass

SAMPLE = 20_000
WIDTH_ROWS = 400
FEATURES = 256
_KIND = np.full(256, 5, np.int64)  # classes of bytes: lower, upper, digit, white space, other bytes above 127, marks
_KIND[97:123], _KIND[65:91], _KIND[48:58], _KIND[128:] = 0, 1, 2, 4
_KIND[[9, 10, 11, 12, 13, 32]] = 3
_MARK = [*b"|#%&*$!.,<>{}=_/"]
N_STATS = 6 + len(_MARK) + 11


def statistics(text: str | None) -> np.ndarray:
    """About 30 shares and logarithms: byte classes, marks, word lengths, and how much words and lines repeat."""
    out = np.zeros(N_STATS)
    raw = (text or "").encode()
    if not raw:
        return out
    counts = np.bincount(np.frombuffer(raw, np.uint8), minlength=256)
    n = len(raw)
    out[:6] = np.bincount(_KIND, counts, 6) / n
    out[6 : 6 + len(_MARK)] = np.sqrt(counts[_MARK] / n)
    words = raw.split()
    m = len(words)
    at = 6 + len(_MARK)
    out[at], out[at + 1] = np.log1p(n) / 12, np.log1p(m) / 10
    if m:
        seen: dict[bytes, int] = {}
        code = np.fromiter([seen.setdefault(w, len(seen)) for w in words], np.int64, m)
        each = np.bincount(code)
        size = np.fromiter(map(len, seen), np.int64, len(seen))
        length = size[code]
        out[at + 2] = length.mean() / 10
        out[at + 3] = length.std() / 10
        out[at + 4] = len(seen) / m
        out[at + 5] = each.max() / m
        out[at + 6] = (code[1:] == code[:-1]).mean() if m > 1 else 0
        pairs = code[1:] * len(seen) + code[:-1]
        out[at + 7] = len(np.unique(pairs)) / (m - 1) if m > 1 else 1
        out[at + 8] = min(1, int(length.max()) / 100)
    lines = [x for x in raw.split(b"\n") if x.strip()]
    if lines:
        out[at + 9] = len(set(lines)) / len(lines)
        out[at + 10] = np.log1p(len(lines)) / 10
    return out


@dataclass
class Model:
    """mean, scale: of the statistics; w, b: random features; beta: ridge weights; x, y: steps of the calibration."""

    mean: np.ndarray
    scale: np.ndarray
    w: np.ndarray
    b: np.ndarray
    beta: np.ndarray
    x: np.ndarray
    y: np.ndarray

    def features(self, stats: np.ndarray) -> np.ndarray:
        z = np.clip((stats - self.mean) / self.scale, -8, 8)
        return np.hstack([np.ones((len(z), 1)), np.cos(z @ self.w + self.b) * np.sqrt(2 / self.w.shape[1])])

    def score(self, stats: np.ndarray) -> np.ndarray:
        if not len(self.x):
            return np.full(len(stats), 0.5)
        return np.clip(np.interp(self.features(stats) @ self.beta, self.x, self.y), 0, 1)


def isotonic(score: np.ndarray, label: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Pool adjacent violators; equal scores are one point. Knots (score, value) for linear interpolation."""
    xs, where = np.unique(score, return_inverse=True)
    weight = np.bincount(where).astype(float)
    mean = np.bincount(where, label) / weight
    blocks: list[list[float]] = []  # value, weight, first, last
    for i, (v, w) in enumerate(zip(mean, weight, strict=True)):
        blocks.append([v, w, i, i])
        while len(blocks) > 1 and blocks[-2][0] >= blocks[-1][0]:
            v2, w2, _, last = blocks.pop()
            v1, w1, first, _ = blocks.pop()
            blocks.append([(v1 * w1 + v2 * w2) / (w1 + w2), w1 + w2, first, last])
    x = np.array([xs[int(i)] for _, _, a, b in blocks for i in (a, b)])
    return x, np.array([v for v, _, _, _ in blocks for _ in (0, 1)])


def fit(docs: DataFrame, labels: DataFrame, label: str = "quality", sample: int = SAMPLE, features: int = FEATURES, ridge: float = 1e-3, seed: int = 7, train=None) -> Model:
    """train: a condition on doc_id for rows that may be learnt from; by default those not held out."""
    spark = docs.sparkSession
    keep = Scratch(spark, "quality")
    chosen = labels.where(F.col("doc_id").isNotNull() & F.col(label).isNotNull() & (~held_out() if train is None else train))
    chosen = chosen.groupBy("doc_id").agg(F.min(label).cast("int").alias("y")).orderBy(F.xxhash64("doc_id"), "doc_id").limit(sample)
    rows = docs.select("doc_id", "text").join(F.broadcast(chosen), "doc_id")  # at most `sample` rows of 12 bytes

    def make():
        return lambda b: {"doc_id": b["doc_id"], "fold": [(int(d) * 2654435761 >> 7) % 2 for d in b["doc_id"]], "y": b["y"], "stats": [statistics(t) for t in b["text"]]}

    stats = text_pass(rows, ["doc_id", "y", "text"], "doc_id long, fold int, y int, stats array<double>", make)
    stats = keep.keep(stats.groupBy("doc_id").agg(F.min(F.struct("stats", "fold", "y")).alias("x")).select("x.fold", "x.y", "x.stats")).repartition(8)
    moments = stats.select(F.posexplode("stats")).groupBy("pos").agg(F.avg("col").alias("m"), F.coalesce(F.stddev_pop("col"), F.lit(0.0)).alias("s"), F.count("*").alias("n")).orderBy("pos").collect()
    if not moments:
        return Model(np.zeros(N_STATS), np.ones(N_STATS), np.zeros((N_STATS, 1)), np.zeros(1), np.zeros(2), np.zeros(0), np.zeros(0))
    mean, scale = np.array([r["m"] for r in moments]), np.array([r["s"] if r["s"] > 1e-9 else 1.0 for r in moments])
    rng = np.random.default_rng(seed)
    some = np.array([r["stats"] for r in stats.orderBy(F.xxhash64("stats")).limit(WIDTH_ROWS).collect()])
    z = np.clip((some - mean) / scale, -8, 8)
    apart = np.sqrt(((z[:, None] - z[None]) ** 2).sum(-1))
    width = max(float(np.median(apart)) * 0.7, 0.5)
    model = Model(mean, scale, rng.normal(size=(N_STATS, features)) / width, rng.uniform(0, 2 * np.pi, features), np.zeros(features + 1), np.zeros(0), np.zeros(0))

    def equations(batches):
        import pyarrow as pa

        total = {}
        for batch in batches:
            if batch.num_rows:
                fold, y = (np.array(batch.column(i).to_pylist(), float) for i in (0, 1))
                f = model.features(np.array(batch.column(2).to_pylist()))
                for k in (0, 1):
                    g, h = f[fold == k], y[fold == k]
                    a, c = total.get(k, (0.0, 0.0))
                    total[k] = (a + g.T @ g, c + g.T @ h)
        yield pa.RecordBatch.from_pydict({"fold": pa.array(list(total), pa.int32()), "a": pa.array([np.asarray(a).tobytes() for a, _ in total.values()], pa.binary()), "c": pa.array([np.asarray(c).tobytes() for _, c in total.values()], pa.binary())})

    size = features + 1
    a, c = np.zeros((2, size, size)), np.zeros((2, size))
    for r in stats.mapInArrow(equations, "fold int, a binary, c binary").collect():  # 8 partitions, 2 rows each
        a[r["fold"]] += np.frombuffer(r["a"]).reshape(size, size)
        c[r["fold"]] += np.frombuffer(r["c"])

    def solve(a, c):
        return np.linalg.solve(a + np.eye(size) * ridge * max(1.0, a[0, 0]) , c)

    betas = [solve(a[1 - k], c[1 - k]) for k in (0, 1)]

    def cross(batches):
        import pyarrow as pa

        for batch in batches:
            fold = np.array(batch.column(0).to_pylist(), int)
            f = model.features(np.array(batch.column(2).to_pylist()).reshape(len(fold), -1)) if len(fold) else np.zeros((0, size))
            yield pa.RecordBatch.from_pydict({"s": np.where(fold == 0, f @ betas[0], f @ betas[1]), "y": pa.array(batch.column(1).to_pylist(), pa.int32())})

    scored = stats.mapInArrow(cross, "s double, y int").collect()  # at most `sample` rows of two numbers
    model.beta = solve(a.sum(0), c.sum(0))
    model.x, model.y = isotonic(np.array([r["s"] for r in scored]), np.array([r["y"] for r in scored], float))
    keep.drop()
    return model


def score(docs: DataFrame, model: Model, threshold: float = 0.7, extra: tuple[str, ...] = ()) -> DataFrame:
    """doc_id, held_out, score, predicted, and the named input columns as they are."""
    types = dict(docs.dtypes)
    schema = ", ".join(f"`{c}` {types[c]}" for c in dict.fromkeys(("doc_id", *extra))) + ", score double"

    def make():
        def work(b):
            return b | {"score": model.score(np.array([statistics(t) for t in b["text"]]).reshape(len(b["text"]), N_STATS))}

        return work

    out = text_pass(docs, list(dict.fromkeys(("doc_id", *extra, "text"))), schema, make)
    return out.withColumns({"held_out": held_out(), "predicted": (F.col("score") >= threshold).cast("int")})


def accepted(docs: DataFrame, model: Model, threshold: float) -> DataFrame:
    """The rows of docs with a score of threshold or more, columns as they are."""
    types = dict(docs.dtypes)

    def make():
        def work(b):
            s = model.score(np.array([statistics(t) for t in b["text"]]).reshape(len(b["text"]), N_STATS))
            return {c: [x for x, ok in zip(v, s >= threshold, strict=True) if ok] for c, v in b.items()}

        return work

    return text_pass(docs, [F.col(f"`{c}`") for c in docs.columns], ", ".join(f"`{c}` {t}" for c, t in types.items()), make)
