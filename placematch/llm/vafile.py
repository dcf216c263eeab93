"""Exact top-k by inner product with a vector-approximation file.

Vectors become integers floor(scale * x). Each dimension is cut into CELLS cells of equal width over its range in the
table; the file holds a byte per dimension, the cell, beside the exact vector in a column of its own. A scan reads the
cells only: from them an upper and a lower bound of every row's score follow for every query of a block, and a row whose
upper bound is below the k-th largest lower bound of a query is out. What is left is read exactly in the order of upper
bounds over the whole file: the first few of each query give its k-th exact score so far, and then all whose bound
reaches it (an equal bound too, as ties go to the smaller id).

Queries are taken in blocks of at most QUERY_BLOCK, one block at a time: its vectors are what the driver holds and
broadcasts, and both are let go before the next. Rows are never copied.

Vectors with numbers so large that sums of products might not be exact have no cells: they are scored with Python
integers, on either side. Scores beyond 64 bits stop at the ends of the range and are ties there.

Null vectors and those with null, NaN or infinite components take no part, on either side, and neither do rows without
an id or an empty vector. Vectors of another length than the query's are no candidates. Repeated rows are candidates
apart, but rows with the query's own id are not; of rows that repeat a query's id the first vector in order asks. An
empty table gives no rows; extra columns are not read.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from placematch.llm.common import Scratch

QUERY_BLOCK = 8_192
ROW_BLOCK = 4_096
CELLS = 64
FIRST = 4  # times k rows of each query are read before the bounds are compared with exact scores
HELD = 500_000  # candidates that a task of the scan holds before it passes them on


def usable(column: str):
    v = F.col(column)
    return v.isNotNull() & (F.size(v) > 0) & F.forall(v, lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < float("inf")))


def _wide(top: float, size: int) -> bool:
    return top * top * max(1, size) >= 2**52


def quantised(x: np.ndarray, scale: float) -> np.ndarray:
    """floor(scale * x); integers as float64 where all sums of products stay exact, else Python integers."""
    y = np.floor(np.asarray(x, np.float64) * scale)
    top = float(np.abs(y).max(initial=0))
    return y if not _wide(top, y.shape[-1]) else np.array([[int(v) for v in r] for r in np.where(np.isfinite(y), y, np.sign(y) * 1e308)], object)


def cells_of(rows: np.ndarray, low: np.ndarray, width: np.ndarray) -> np.ndarray:
    return np.clip((rows - low) // width, 0, CELLS - 1).astype(np.uint8)


def grid(low: np.ndarray, high: np.ndarray) -> np.ndarray:
    return np.maximum(1.0, np.ceil((high - low + 1) / CELLS))


def bounds(queries: np.ndarray, cells: np.ndarray, low: np.ndarray, width: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(upper, lower) bounds of the scores of rows in these cells: a product with the cell numbers, and one term a query."""
    base = (queries * width) @ cells.T.astype(np.float64) + (queries @ low)[:, None]
    return base + (np.maximum(queries, 0) @ (width - 1))[:, None], base + (np.minimum(queries, 0) @ (width - 1))[:, None]


class TopK:
    """The k best rows of each query over blocks of rows in memory; by whole products if numbers are large."""

    def __init__(self, ids: np.ndarray, queries: np.ndarray, k: int):
        self.ids, self.q, self.k = ids, queries, k
        self.best: list[list[tuple[int, int]]] = [[] for _ in ids]  # (-score, id), sorted
        self.read = 0

    def _worst(self) -> np.ndarray:
        return np.array([-b[-1][0] if len(b) == self.k else -np.inf for b in self.best], float)

    def block(self, ids: np.ndarray, rows: np.ndarray) -> None:
        n = len(ids)
        if not n:
            return
        if rows.dtype == object or self.q.dtype == object:
            for i, q in enumerate(self.q):
                self._take(i, ids, np.array([max(-(2**63), min(2**63 - 1, int(s))) for s in rows.astype(object) @ q.astype(object)], object))
            return
        low = rows.min(0)
        width = grid(low, rows.max(0))
        up, down = bounds(self.q, cells_of(rows, low, width), low, width)
        own = self.ids[:, None] == ids[None, :]
        up[own] = down[own] = -np.inf
        if n > self.k:
            sure = np.partition(down, n - self.k, 1)[:, n - self.k]
        else:
            sure = np.full(len(self.q), -np.inf)
        limit = np.maximum(sure, self._worst())
        for i in np.flatnonzero((up >= limit[:, None]).any(1)):
            u = up[i]
            some = np.flatnonzero((u >= limit[i]) & (u > -np.inf))
            some = some[np.argsort(-u[some], kind="stable")]
            at, step, bound = 0, 4 * self.k, limit[i]
            while at < len(some) and u[some[at]] >= bound:
                part = some[at : at + step]
                part = part[u[part] >= bound]
                self.read += len(part)
                self._take(i, ids[part], rows[part] @ self.q[i])
                if len(self.best[i]) == self.k:
                    bound = max(bound, -self.best[i][-1][0])
                at, step = at + step, step * 2

    def _take(self, i: int, ids: np.ndarray, scores: np.ndarray) -> None:
        other = ids != self.ids[i]
        ids, scores = ids[other], scores[other]
        if len(ids) > 4 * self.k and scores.dtype != object:  # ties with the k-th stay
            edge = np.partition(scores, len(scores) - self.k)[len(scores) - self.k]
            ids, scores = ids[scores >= edge], scores[scores >= edge]
        new = sorted(zip((-int(s) for s in scores), map(int, ids), strict=True))[: self.k]
        self.best[i] = sorted(self.best[i] + new)[: self.k]


def _vectors(column: pa.Array) -> list[tuple[np.ndarray, np.ndarray]]:
    """(positions, matrix) of the vectors of each length in a column of lists of doubles."""
    flat, ends = column.flatten().to_numpy(zero_copy_only=False), np.array(column.value_lengths().to_pylist(), np.int64)
    return [(at, flat[np.repeat(ends == d, ends)].reshape(-1, d)) for d in np.unique(ends).tolist() for at in (np.flatnonzero(ends == d),)]


def _floored(x: np.ndarray, scale: float) -> tuple[np.ndarray, np.ndarray]:
    """(floor(scale * x), which rows are wide)."""
    with np.errstate(over="ignore"):
        y = np.floor(x * scale)
    y = np.where(np.isfinite(y), y, np.sign(y) * 1e308)
    top = np.abs(y).max(1, initial=0)
    with np.errstate(over="ignore"):
        return y, top * top * max(1, y.shape[1]) >= 2**52


def build(rows: DataFrame, scale: float, keep: Scratch) -> tuple[DataFrame, dict[int, tuple[np.ndarray, np.ndarray]]]:
    """((row, id, size, cells, exact) of (id, v), written; by length of vectors, the low ends and the widths of cells).
    row numbers the rows of the file; cells is null for wide vectors."""
    def ranges(batches):
        for batch in batches:
            out = [[], [], [], []]
            for _, x in _vectors(batch.column(0)):
                y, wide = _floored(x, scale)
                y = y[~wide]
                if len(y):
                    for o, v in zip(out, (np.full(y.shape[1], y.shape[1]), np.arange(y.shape[1]), y.min(0), y.max(0)), strict=True):
                        o.extend(v.tolist())
            yield pa.RecordBatch.from_arrays([pa.array(o, t) for o, t in zip(out, (pa.int32(), pa.int32(), pa.float64(), pa.float64()), strict=True)], names=["size", "pos", "low", "high"])

    found: dict[int, list] = {}
    # One row for each dimension of each length: bounded by the width of the vectors, not by their number.
    for r in rows.select("v").mapInArrow(ranges, "size int, pos int, low double, high double").groupBy("size", "pos").agg(F.min("low").alias("low"), F.max("high").alias("high")).orderBy("size", "pos").collect():
        found.setdefault(r["size"], []).append((r["low"], r["high"]))
    grids = {d: (low, grid(low, high)) for d, x in found.items() for low, high in [np.array(x).T]}

    def quantise(batches):
        for batch in batches:
            n = batch.num_rows
            size, cells, exact = np.zeros(n, np.int32), [None] * n, [b""] * n
            for at, x in _vectors(batch.column(2)):
                y, wide = _floored(x, scale)
                size[at] = x.shape[1]
                near = cells_of(y, *grids[x.shape[1]]) if x.shape[1] in grids else None
                for i, (k, v, w) in enumerate(zip(at.tolist(), y, wide.tolist(), strict=True)):
                    exact[k] = v.tobytes()
                    cells[k] = None if w else near[i].tobytes()
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(size), pa.array(cells, pa.binary()), pa.array(exact, pa.binary())], names=["row", "id", "size", "cells", "exact"])

    numbered = rows.select(F.monotonically_increasing_id().alias("row"), "id", "v")
    return keep.keep(numbered.mapInArrow(quantise, "row long, id long, size int, cells binary, exact binary")), grids


def _scan(file: DataFrame, shared, grids: dict, k: int) -> DataFrame:
    """(query_id, row, id, up, down) of rows that may be among a query's k best, by what each task has seen of the cells."""
    def run(batches):
        sides = {d: (ids, q, np.full((len(ids), k), -np.inf), [[], []]) for d, (ids, q) in shared.value[0].items() if d in grids}

        def emitted(ids, worst, held):
            if not held[0]:
                return None
            i, row, own, up, down = (np.concatenate(x) for x in zip(*held[0], strict=True))
            ok = up >= worst[i]
            held[0].clear()
            held[1].clear()
            return pa.RecordBatch.from_pydict({"query_id": pa.array(ids[i][ok]), "row": pa.array(row[ok]), "id": pa.array(own[ok]), "up": pa.array(up[ok]), "down": pa.array(down[ok])})

        for batch in batches:
            for at in range(0, batch.num_rows, ROW_BLOCK):
                piece = batch.slice(at, ROW_BLOCK)
                size = piece.column(2).to_numpy()
                for d, (ids, q, top, held) in sides.items():
                    some = np.flatnonzero(size == d)
                    if not len(some):
                        continue
                    picked = piece.take(pa.array(some))
                    row, own = picked.column(0).to_numpy(), picked.column(1).to_numpy()
                    cells = np.frombuffer(b"".join(picked.column(3).to_pylist()), np.uint8).reshape(-1, d)
                    up, down = bounds(q, cells, *grids[d])
                    self_ = ids[:, None] == own[None]
                    up[self_] = down[self_] = -np.inf
                    best = down if down.shape[1] <= k else -np.partition(-down, k - 1, 1)[:, :k]
                    top[:] = -np.sort(-np.hstack([top, best]), 1)[:, :k]
                    i, j = np.nonzero((up >= top[:, -1:]) & (up > -np.inf))
                    held[0].append((i, row[j], own[j], up[i, j], down[i, j]))
                    held[1].append(len(i))
                    if sum(held[1]) > HELD and (got := emitted(ids, top[:, -1], held)):
                        yield got
        for ids, _, top, held in sides.values():
            if got := emitted(ids, top[:, -1], held):
                yield got

    return file.where("cells is not null").select("row", "id", "size", "cells").mapInArrow(run, "query_id long, row long, id long, up double, down double")


def _scores(pairs: DataFrame, file: DataFrame, shared) -> DataFrame:
    """(query_id, id, score) of candidates, from the exact vectors that they name."""
    def run(batches):
        where = {int(i): (q, n) for ids, q in shared.value[0].values() for n, i in enumerate(ids)}
        for batch in batches:
            score = [int(np.dot(where[i][0][where[i][1]], np.frombuffer(x, np.float64))) for i, x in zip(batch.column(0).to_pylist(), batch.column(2).to_pylist(), strict=True)]
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(score, pa.int64())], names=["query_id", "id", "score"])

    return pairs.select("query_id", "row").join(file.select("row", "id", "exact"), "row").select("query_id", "id", "exact").mapInArrow(run, "query_id long, id long, score long")


def _wide_scores(file: DataFrame, shared, k: int) -> DataFrame:
    """(query_id, id, score) of the best of each task where the row or the query is wide, with Python integers."""
    def run(batches):
        narrow, wide = shared.value
        tops = [(d, only, TopK(ids, q.astype(object), k)) for side, only in ((narrow, True), (wide, False)) for d, (ids, q) in side.items()]
        for batch in batches:
            size, own, cells, exact = (batch.column(i).to_pylist() for i in range(4))
            for d, only, top in tops:
                some = [i for i, s in enumerate(size) if s == d and (cells[i] is None or not only)]
                if some:
                    top.block(np.array([own[i] for i in some], np.int64), np.array([[int(v) for v in np.frombuffer(exact[i], np.float64)] for i in some], object))
        found = [(int(q), i, -s) for _, _, t in tops for q, best in zip(t.ids, t.best, strict=True) for s, i in best]
        yield pa.RecordBatch.from_pydict({n: pa.array([f[j] for f in found], pa.int64()) for j, n in enumerate(("query_id", "id", "score"))})

    return file.select("size", "id", "cells", "exact").mapInArrow(run, "query_id long, id long, score long")


def _blocks(queries: DataFrame, scale: float):
    """({length: (ids, vectors)} of narrow queries, the same of wide ones) for each QUERY_BLOCK queries in turn."""
    held: list = []
    for r in queries.toLocalIterator():
        held.append((r["id"], r["v"]))
        if len(held) == QUERY_BLOCK:
            yield _sides(held, scale)
            held = []
    if held:
        yield _sides(held, scale)


def _sides(held: list, scale: float):
    by: dict[tuple[int, bool], tuple[list, list]] = {}
    for i, v in held:
        y, wide = _floored(np.array([v], np.float64), scale)
        ids, vs = by.setdefault((len(v), bool(wide[0])), ([], []))
        ids.append(i)
        vs.append(y[0])
    out: tuple[dict, dict] = {}, {}
    for (d, wide), (ids, vs) in by.items():
        out[wide][d] = np.array(ids, np.int64), np.array([[int(x) for x in v] for v in vs], object) if wide else np.array(vs)
    return out


def search(rows: DataFrame, queries: DataFrame, k: int = 5, scale: float = 256.0, id_column: str = "vec_id", vector: str = "embedding") -> DataFrame:
    """query_id, rank (from 1), the candidate's id, score: each query's k best rows of other ids."""
    spark = rows.sparkSession
    keep = Scratch(spark, "vafile")
    prepared = lambda df: df.where(usable(vector) & F.col(id_column).isNotNull()).select(F.col(id_column).cast("long").alias("id"), F.transform(vector, lambda x: x.cast("double")).alias("v"))
    file, grids = build(prepared(rows), scale, keep)
    queries = keep.keep(prepared(queries).groupBy("id").agg(F.min("v").alias("v")))
    any_wide = not file.where("cells is null").isEmpty()
    kind = T._parse_datatype_string("query_id long, id long, score long")
    parts = []
    for sides in _blocks(queries, scale):
        shared = spark.sparkContext.broadcast(sides)
        by = Window.partitionBy("query_id")
        near = keep.keep(_scan(file, shared, grids, k))
        least = near.withColumn("turn", F.row_number().over(by.orderBy(F.desc("down")))).where(F.col("turn") <= k).groupBy("query_id").agg(F.when(F.count("*") == k, F.min("down")).otherwise(F.lit(float("-inf"))).alias("sure"))
        near = near.join(least, "query_id").where("up >= sure").select("query_id", "row", "id", "up")
        first = near.withColumn("turn", F.row_number().over(by.orderBy(F.desc("up"), "id", "row"))).where(F.col("turn") <= FIRST * k).select("query_id", "row")
        first = keep.keep(first)
        read = keep.keep(_scores(first, file, shared))
        worst = read.withColumn("turn", F.row_number().over(by.orderBy(F.desc("score")))).where(F.col("turn") <= k).groupBy("query_id").agg(F.when(F.count("*") == k, F.min("score").cast("double")).otherwise(F.lit(float("-inf"))).alias("worst"))
        more = near.join(worst, "query_id").where("up >= worst").join(first, ["query_id", "row"], "left_anti")
        got = read.unionByName(_scores(more, file, shared))
        if any_wide or sides[1]:
            got = got.unionByName(_wide_scores(file, shared, k))
        ranked = got.withColumn("rank", F.row_number().over(by.orderBy(F.desc("score"), "id"))).where(F.col("rank") <= k)
        parts.append(keep.keep(ranked.select("query_id", "rank", "id", "score")))
        shared.destroy()
        keep.drop(*range(keep.n - 3, keep.n))
    out = parts[0] if parts else spark.createDataFrame([], T.StructType([*kind.fields, T.StructField("rank", T.IntegerType())]))
    for p in parts[1:]:
        out = out.unionByName(p)
    return out.select("query_id", F.col("rank").cast("int").alias("rank"), F.col("id").alias(id_column), "score")
