"""Near-dedup of embeddings by NN-descent.

Equal vectors of a label are one node from the start. Each node starts with neighbours from short runs of rows sorted
by random hyperplane codes. A round then joins every node's neighbours, forward and reverse, among themselves
(neighbours of neighbours; only pairs with a neighbour that is new since the last round), scores the pairs exactly and
keeps each node's best `width`; rounds go on until few lists change.

A list that is full of links is saturated: it may hold back more. Saturated lists are enlarged without a cap. Links give
provisional components; the saturated nodes of a component lie in rings around its pivot by their angle to it, and the
triangle inequality says of two rings, or of two components, whether all their pairs are links, none are, or both may
occur. Only in the last case are cosines computed, block by block, and each block pair returns a count per row, never
pairs; two components that turn out linked become one. A link with an unsaturated end is in that end's list.

An audit compares a stated number of nodes, half drawn from all, half from those with a near neighbour, with all rows of
their label, and gives the share of their links that lists and enlargement hold. While it is below `recall`, more starts
and rounds follow; if it stays below `least` an error is raised rather than a partial result returned.

Cosines are computed in double precision from the input components. Labels of any type are compared by their text form.
Rows whose vector is null, empty, all zero or has a null, NaN or infinite component, and rows whose label is null, link
with nothing: their component is their own id. Vectors of different lengths do not link. Rows without an id are not
returned; rows that repeat an id are one vector (the first in order). Ties go to the smaller id. An empty table gives no
rows; extra columns are not read.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from placematch.llm.common import Scratch
from placematch.llm.components import components
from placematch.llm.vafile import usable

WIDTH = 12
RUN = 64  # rows on either side that a start compares with
START = 8  # neighbours that one order of rows gives a node
BLOCK = 256
AUDIT = 512
RINGS = 4  # rings in the angle of the threshold
SLACK = 1e-6  # radians by which bounds are widened, far above rounding
EDGE = "u long, v long, sim double"


def _matrix(raw: list[bytes]) -> np.ndarray:
    return np.frombuffer(b"".join(raw), np.float64).reshape(len(raw), -1) if raw else np.zeros((0, 0))


def _cosines(x: np.ndarray, y: np.ndarray) -> np.ndarray:
    return (x @ y.T) / np.sqrt((x * x).sum(1))[:, None] / np.sqrt((y * y).sum(1))[None]


def _edges(u, v, s) -> pa.RecordBatch:
    return pa.RecordBatch.from_pydict({"u": pa.array(np.asarray(u, np.int64)), "v": pa.array(np.asarray(v, np.int64)), "sim": pa.array(np.asarray(s, np.float64))})


def starts(nodes: DataFrame, tables: int, seed: int, width: int = START, run: int = RUN) -> DataFrame:
    """Edges from each node to its best `width` among the rows at most about `run` places away in the order of label and
    hyperplane code; one order per table."""
    out = None
    n = int(nodes.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    for t in range(tables):
        planes: dict[int, np.ndarray] = {}

        def coded(batches, t=t, planes=planes):
            for batch in batches:
                codes = []
                for r in batch.column(3).to_pylist():
                    x = np.frombuffer(r, np.float64)
                    plane = planes.setdefault(len(x), np.random.default_rng((seed, t, len(x))).normal(size=(len(x), 32)))
                    codes.append(int.from_bytes(np.packbits(x @ plane > 0).tobytes(), "big"))
                yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(codes, pa.int64())], names=["node", "label", "size", "raw", "code"])

        def best_of(before, own, after):
            near = [p for p in (before, own, after) if p]
            ids, x = np.concatenate([p[0] for p in near]), np.concatenate([p[1] for p in near])
            s = _cosines(own[1], x)
            s[own[0][:, None] == ids[None]] = -2.0
            k = min(width, len(ids) - 1)
            if k < 1:
                return None
            top = np.argpartition(-s, k - 1, 1)[:, :k]
            return _edges(np.repeat(own[0], k), ids[top].ravel(), np.take_along_axis(s, top, 1).ravel())

        def local(batches):
            def blocks():
                held, key = [], None
                for batch in batches:
                    for node, label, size, raw in zip(*(batch.column(i).to_pylist() for i in range(4)), strict=True):
                        if held and ((label, size) != key or len(held) == run):
                            yield key, (np.array([h[0] for h in held], np.int64), _matrix([h[1] for h in held]))
                            held = []
                        key = (label, size)
                        held.append((node, raw))
                if held:
                    yield key, (np.array([h[0] for h in held], np.int64), _matrix([h[1] for h in held]))

            before = own = key = None
            for k, after in blocks():
                if own and (got := best_of(before, own, after if k == key else None)):
                    yield got
                before, own, key = own if k == key else None, after, k
            if own and (got := best_of(before, own, None)):
                yield got

        code = nodes.select("node", "label", "size", "raw").mapInArrow(coded, "node long, label string, size int, raw binary, code long")
        got = code.repartitionByRange(n, "label", "size", "code", "node").sortWithinPartitions("label", "size", "code", "node").mapInArrow(local, EDGE)
        out = got if out is None else out.unionByName(got)
    return out


def best(graph: DataFrame | None, more: DataFrame, width: int) -> DataFrame:
    """(u, v, sim, new): each node's best `width` of its list and more edges; new: not in the list before."""
    more = more.withColumn("new", F.lit(True))
    edges = more if graph is None else graph.withColumn("new", F.lit(False)).unionByName(more)
    by = Window.partitionBy("u").orderBy(F.desc("sim"), "v")
    edges = edges.groupBy("u", "v").agg(F.max("sim").alias("sim"), F.min("new").alias("new"))
    return edges.withColumn("rank", F.row_number().over(by)).where(F.col("rank") <= width).drop("rank")


def joined(graph: DataFrame, nodes: DataFrame, width: int, salt: int) -> DataFrame:
    """Better edges among each node's forward and reverse neighbours where one of the two is new. Of a node's reverse
    neighbours the first by hash in each of `width` slots are joined: a sample of the exploration, not of the result,
    and an aggregate by (node, slot), so that a hub is not one task's."""
    worst = graph.groupBy("u").agg(F.min("sim").alias("worst"), F.count("*").alias("n")).select(F.col("u").alias("v"), F.when(F.col("n") >= width, F.col("worst")).otherwise(-2.0).alias("worst"))
    turn = F.xxhash64("u", F.lit(salt))
    back = graph.groupBy(F.col("v").alias("x"), F.pmod(turn, F.lit(width)).alias("slot")).agg(F.min(F.struct(~F.col("new"), turn, F.col("u"))).alias("first"))
    back = back.select(F.col("x").alias("u"), F.col("first.u").alias("v"), (~F.col("first.col1")).alias("new"))
    lists = graph.select("u", "v", "new").unionByName(back).groupBy("u", "v").agg(F.max("new").alias("new"))
    fresh = lists.where("new").select("u").distinct()
    lists = lists.join(fresh, "u", "left_semi").unionByName(fresh.select("u", F.col("u").alias("v"), F.lit(False).alias("new")))
    withv = lists.join(nodes.select(F.col("node").alias("v"), "raw").join(worst, "v", "left"), "v")
    grouped = withv.groupBy("u").agg(F.collect_list(F.struct("v", "new", "worst", "raw")).alias("near"))

    def run(batches):
        for batch in batches:
            us, vs, ss = [], [], []
            near = batch.column(0)
            ends = np.r_[0, np.cumsum(near.value_lengths().to_pylist())].astype(int)
            flat = near.flatten()
            ids, new = flat.field("v").to_numpy(), flat.field("new").to_numpy(zero_copy_only=False)
            worst = np.array([-2.0 if w is None else w for w in flat.field("worst").to_pylist()])
            raw = flat.field("raw").to_pylist()
            for s, e in zip(ends[:-1], ends[1:], strict=True):
                x = _matrix(raw[s:e])
                sims, own, fresh = _cosines(x, x), ids[s:e], new[s:e]
                i, j = np.nonzero((sims > worst[s:e, None]) & (own[:, None] != own[None]) & (fresh[:, None] | fresh[None]))
                us.append(own[i])
                vs.append(own[j])
                ss.append(sims[i, j])
            none = [np.zeros(0)]
            u, v, sim = np.concatenate(us or none), np.concatenate(vs or none), np.concatenate(ss or none)
            if len(u):  # a pair that many lists propose leaves a batch once, and of a node's no more than can stay
                order = np.lexsort((v, -sim, u))
                u, v, sim = u[order], v[order], sim[order]
                once = np.r_[True, (u[1:] != u[:-1]) | (v[1:] != v[:-1])]
                u, v, sim = u[once], v[once], sim[once]
                first = np.r_[0, np.flatnonzero(u[1:] != u[:-1]) + 1]
                some = np.arange(len(u)) - np.repeat(first, np.diff(np.r_[first, len(u)])) < width
                u, v, sim = u[some], v[some], sim[some]
            yield _edges(u, v, sim)

    return grouped.select("near").mapInArrow(run, EDGE)


def full_lists(graph: DataFrame, threshold: float, width: int) -> DataFrame:
    """(node): saturated nodes, whose lists hold links only and are full."""
    return graph.where(F.col("sim") >= threshold).groupBy(F.col("u").alias("node")).agg(F.count("*").alias("n")).where(F.col("n") >= width).select("node")


def _with_angles(dense: DataFrame, pivots: DataFrame) -> DataFrame:
    """dense rows with their angle to the pivot of their component."""
    def run(batches):
        for batch in batches:
            names = batch.schema.names
            x, p = batch.column(names.index("raw")).to_pylist(), batch.column(names.index("pivot")).to_pylist()
            cos = [float(np.dot(a := np.frombuffer(r, np.float64), b := np.frombuffer(q, np.float64)) / np.sqrt(np.dot(a, a)) / np.sqrt(np.dot(b, b))) for r, q in zip(x, p, strict=True)]
            yield pa.RecordBatch.from_arrays([*batch.columns[:-1], pa.array(np.arccos(np.clip(np.array(cos), -1, 1)))], names=[*names[:-1], "angle"])

    kind = "component long, node long, label string, size int, raw binary, copies long, angle double"
    return dense.join(pivots.select("component", "pivot"), "component").select("component", "node", "label", "size", "raw", "copies", "pivot").mapInArrow(run, kind)


def _near_components(spheres: DataFrame, reach: float) -> DataFrame:
    """(a, b, apart): pairs of components of one label, each with itself too, whose members may be links, and the angle between
    their pivots; by blocks of pivots, of which nothing but such pairs is returned."""
    sizes = spheres.groupBy("label", "size").agg(F.ceil(F.count("*") / BLOCK).cast("int").alias("blocks"))
    placed = spheres.join(sizes, ["label", "size"]).withColumn("block", F.pmod(F.xxhash64("component"), F.col("blocks")).cast("int"))
    packed = placed.groupBy("label", "size", "block", "blocks").agg(F.collect_list(F.struct("component", "pivot", "radius")).alias("rows"))
    pairs = packed.select("label", "size", F.col("rows").alias("x"), "block", F.explode(F.sequence(F.lit(0), F.col("block"))).alias("other")).join(packed.select("label", "size", F.col("block").alias("other"), F.col("rows").alias("y")), ["label", "size", "other"])

    def run(batches):
        for batch in batches:
            for x, y in zip(*(batch.column(i).to_pylist() for i in (0, 1)), strict=True):
                angle = np.arccos(np.clip(_cosines(_matrix([r["pivot"] for r in x]), _matrix([r["pivot"] for r in y])), -1, 1))
                a, b = (np.array([r["component"] for r in s], np.int64) for s in (x, y))
                limit = reach + np.array([r["radius"] for r in x])[:, None] + np.array([r["radius"] for r in y])[None] + SLACK
                i, j = np.nonzero((angle <= limit) | (a[:, None] == b[None]))
                low, high = np.minimum(a[i], b[j]), np.maximum(a[i], b[j])
                yield pa.RecordBatch.from_pydict({"a": pa.array(low), "b": pa.array(high), "apart": pa.array(np.where(low == high, 0.0, angle[i, j]))})

    return pairs.select("x", "y").mapInArrow(run, "a long, b long, apart double").groupBy("a", "b").agg(F.min("apart").alias("apart"))


def enlarged(nodes: DataFrame, graph: DataFrame, full: DataFrame, placed: DataFrame, threshold: float, keep: Scratch) -> tuple[DataFrame, DataFrame]:
    """((node, links): links, copies counted, of each saturated node with saturated nodes; (a, b): components that are linked)."""
    reach = float(np.arccos(threshold))
    ring = reach / RINGS
    dense = nodes.join(full, "node", "left_semi").join(placed, "node")
    weight = graph.where(F.col("sim") >= threshold).groupBy(F.col("u").alias("node")).agg(F.sum("sim").alias("weight"))
    pivots = dense.join(weight, "node").groupBy("component").agg(F.max(F.struct("weight", -F.col("node"), "raw")).alias("p")).select("component", F.col("p.raw").alias("pivot"))
    dense = keep.keep(_with_angles(dense, pivots)).withColumn("ring", F.floor(F.col("angle") / ring).cast("int"))
    rings = keep.keep(dense.groupBy("component", "label", "size", "ring").agg(F.count("*").alias("n"), F.sum("copies").alias("copies"), F.max("angle").alias("radius")))
    spheres = rings.groupBy("component", "label", "size").agg(F.max("radius").alias("radius")).join(pivots, "component")
    near = keep.keep(_near_components(spheres, reach))

    # Two rings of one component that lie within the reach of each other, pivot between them: all pairs are links.
    each = rings.where(F.col("ring") <= RINGS - 2).select("component", "ring", F.explode(F.sequence(F.lit(0), F.lit(RINGS - 2) - F.col("ring"))).alias("other"))
    bulk = each.join(rings.select("component", F.col("ring").alias("other"), "copies"), ["component", "other"]).groupBy("component", "ring").agg(F.sum("copies").alias("sure"))
    certain = dense.join(bulk, ["component", "ring"]).select("node", (F.col("sure") - F.col("copies")).alias("links"), F.lit(None).cast("long").alias("a"), F.lit(None).cast("long").alias("b"))

    slots = rings.select("component", "ring", F.ceil(F.col("n") / BLOCK).cast("int").alias("slots"))
    blocks = keep.keep(dense.join(slots, ["component", "ring"]).withColumn("slot", F.pmod(F.xxhash64("node"), F.col("slots")).cast("int"))
                       .groupBy("component", "ring", "slot").agg(F.collect_list(F.struct("node", "copies", "raw")).alias("rows")))
    side = lambda c, x: slots.select(F.col("component").alias(c), F.col("ring").alias(f"r{x}"), F.col("slots").alias(f"s{x}"))
    gap = F.when(F.col("a") == F.col("b"), F.greatest(F.col("r1") - F.col("r2"), F.col("r2") - F.col("r1")) - 1) \
        .otherwise(F.greatest(F.col("apart") / ring - F.col("r1") - F.col("r2") - 2, F.col("r1") - F.col("r2") - 1 - F.col("apart") / ring, F.col("r2") - F.col("r1") - 1 - F.col("apart") / ring))
    todo = near.join(side("a", 1), "a").join(side("b", 2), "b").where((gap * ring <= reach + SLACK) & ~((F.col("a") == F.col("b")) & (F.col("r1") + F.col("r2") + 2 <= RINGS)))
    todo = todo.withColumn("t1", F.explode(F.sequence(F.lit(0), F.col("s1") - 1))).withColumn("t2", F.explode(F.sequence(F.lit(0), F.col("s2") - 1)))
    todo = todo.where((F.col("a") < F.col("b")) | (F.col("r1") < F.col("r2")) | ((F.col("r1") == F.col("r2")) & (F.col("t1") <= F.col("t2"))))
    pick = lambda c, x: blocks.select(F.col("component").alias(c), F.col("ring").alias(f"r{x}"), F.col("slot").alias(f"t{x}"), F.col("rows").alias("xy"[x - 1]))
    met = todo.join(pick("a", 1), ["a", "r1", "t1"]).join(pick("b", 2), ["b", "r2", "t2"]).withColumn("same", (F.col("a") == F.col("b")) & (F.col("r1") == F.col("r2")) & (F.col("t1") == F.col("t2")))

    def count(batches):
        for batch in batches:
            for k in range(batch.num_rows):
                a, b, same = (batch.column(i)[k].as_py() for i in (0, 1, 2))
                sides = []
                for i in (3, 4):
                    rows = batch.column(i)[k].values
                    sides.append((rows.field("node").to_numpy(), rows.field("copies").to_numpy(), _matrix(rows.field("raw").to_pylist())))
                (ids, copies, x), (others, more, y) = sides
                hit = _cosines(x, y) >= threshold
                if same:
                    np.fill_diagonal(hit, False)
                    node, links = ids, hit @ more
                else:
                    node, links = np.r_[ids, others], np.r_[hit @ more, copies @ hit]
                some = links > 0
                cross = a != b
                none = pa.nulls(int(some.sum()), pa.int64())
                yield pa.RecordBatch.from_arrays([pa.array(node[some]), pa.array(links[some].astype(np.int64)), *([pa.array(np.full(some.sum(), c, np.int64)) for c in (a, b)] if cross else [none, none])], names=["node", "links", "a", "b"])

    counted = keep.keep(met.select("a", "b", "same", "x", "y").mapInArrow(count, "node long, links long, a long, b long").unionByName(certain))
    return counted.groupBy("node").agg(F.sum("links").alias("links")), counted.where("a is not null").select("a", "b").distinct()


def audit(nodes: DataFrame, graph: DataFrame, threshold: float, count: int = AUDIT, salt: int = 0, full: DataFrame | None = None) -> tuple[int, int]:
    """(links that a comparison of `count` nodes with all rows of their labels finds, those of them that the lists hold or
    enlargement will). Half of the nodes are drawn from all, half from those with a near neighbour in the graph. full: the saturated nodes."""
    full = nodes.select("node").where("false") if full is None else full
    marked = nodes.join(full.withColumn("full", F.lit(True)), "node", "left").select("node", "label", "size", "raw", F.coalesce("full", F.lit(False)).alias("full"))
    near = marked.join(graph.where(F.col("sim") >= threshold - 0.08).select(F.col("u").alias("node")).distinct(), "node", "left_semi")
    halves = [rows.orderBy(F.xxhash64("node", F.lit(salt))).limit(n).collect() for rows, n in ((marked, count - count // 2), (near, count // 2))]
    picked = {r["node"]: r for rows in halves for r in rows}.values()
    held = nodes.sparkSession.sparkContext.broadcast([(r["node"], r["label"], r["raw"], r["full"]) for r in picked])  # at most `count` vectors

    def run(batches):
        groups: dict = {}
        for node, label, raw, whole in held.value:
            groups.setdefault((label, len(raw) // 8), []).append((node, raw, whole))
        for batch in batches:
            ids, labels, sizes, raw, whole = (batch.column(i).to_pylist() for i in range(5))
            for (label, size), own in groups.items():
                at = [i for i, x in enumerate(labels) if x == label and sizes[i] == size]
                if not at:
                    continue
                there, q = np.array([ids[i] for i in at], np.int64), np.array([n for n, _, _ in own], np.int64)
                hit = (_cosines(_matrix([r for _, r, _ in own]), _matrix([raw[i] for i in at])) >= threshold) & (q[:, None] != there[None])
                both = np.array([w for _, _, w in own])[:, None] & np.array([whole[i] for i in at])[None]
                i, j = np.nonzero(hit & ~both)
                sums = (hit & both).sum(1)
                yield pa.RecordBatch.from_pydict({"u": pa.array(np.r_[q[i], q]), "v": pa.array([*there[j].tolist(), *[None] * len(q)], pa.int64()), "n": pa.array(np.r_[np.ones(len(i), np.int64), sums])})

    true = marked.mapInArrow(run, "u long, v long, n long")
    links = graph.where(F.col("sim") >= threshold)
    either = links.select("u", "v").unionByName(links.select(F.col("v").alias("u"), F.col("u").alias("v"))).distinct().withColumn("hit", F.lit(1))
    r = true.join(either, ["u", "v"], "left").agg(F.sum("n").alias("n"), F.sum(F.when(F.col("v").isNull() | F.col("hit").isNotNull(), F.col("n"))).alias("hit")).first()
    return r["n"] or 0, r["hit"] or 0


def link(vectors: DataFrame, threshold: float = 0.93, width: int = WIDTH, tables: int = 4, rounds: int = 3, recall: float = 0.995, least: float = 0.9, attempts: int = 4, id_column: str = "vec_id", vector: str = "embedding", label: str = "label", run: int = RUN, log: list | None = None) -> DataFrame:
    """One row per id: n_links, component_id, kept. rounds: of each attempt. log: gets (links in the audit, found) of each
    attempt. Raises ValueError if the last audit is below `least`."""
    keep = Scratch(vectors.sparkSession, "descent")
    named = vectors.where(F.col(id_column).isNotNull())
    ids = named.select(F.col(id_column).cast("long").alias("id")).distinct()
    able = named.where(usable(vector) & F.col(label).isNotNull() & F.exists(vector, lambda x: x != 0))

    def packed(batches):
        for batch in batches:
            values = batch.column(2)
            flat, ends = values.flatten().to_numpy(zero_copy_only=False).astype(np.float64), np.r_[0, np.cumsum(values.value_lengths().to_pylist())].astype(int)
            raw = [(flat[s:e] + 0.0).tobytes() for s, e in zip(ends[:-1], ends[1:], strict=True)]
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array([len(r) // 8 for r in raw], pa.int32()), pa.array(raw, pa.binary())], names=["id", "label", "size", "raw"])

    rows = able.select(F.col(id_column).cast("long").alias("id"), F.col(label).cast("string").alias("label"), F.transform(vector, lambda x: x.cast("double")).alias("v"))
    rows = rows.mapInArrow(packed, "id long, label string, size int, raw binary").groupBy("id").agg(F.min(F.struct("label", "size", "raw")).alias("x")).select("id", "x.*")
    rows = keep.keep(rows)
    nodes = keep.keep(rows.groupBy("label", "size", "raw").agg(F.min("id").alias("node"), F.count("*").alias("copies")).select("node", "label", "size", "raw", "copies"))
    graph = None
    for attempt in range(attempts):
        graph = keep.keep(best(graph, starts(nodes, tables, 5 + attempt, run=run), width))
        for i in range(rounds):
            graph = keep.keep(best(graph, joined(graph, nodes, width, 10 * attempt + i), width))
            total, changed = graph.agg(F.count("*"), F.sum(F.col("new").cast("long"))).first()
            if (changed or 0) <= 0.002 * total:
                break
        full = keep.keep(full_lists(graph, threshold, width))
        n, hit = audit(nodes, graph, threshold, salt=attempt, full=full)
        if log is not None:
            log.append((n, hit))
        if hit >= recall * n:
            break
    if hit < least * n:
        raise ValueError(f"the audit finds {hit} of {n} links after {attempts} attempts; raise tables, rounds or width")

    links = graph.where(F.col("sim") >= threshold).select("u", "v")
    placed = keep.keep(components(links, keep, "u", "v"))
    whole = full.withColumn("whole", F.lit(True))
    both = links.unionByName(links.select(F.col("v").alias("u"), F.col("u").alias("v"))).distinct()
    both = both.join(whole.select(F.col("node").alias("u"), "whole"), "u", "left").join(whole.select(F.col("node").alias("v"), F.col("whole").alias("other")), "v", "left")
    listed = both.where("whole is null or other is null").join(nodes.select(F.col("node").alias("v"), "copies"), "v").groupBy(F.col("u").alias("node")).agg(F.sum("copies").alias("links"))
    if not full.isEmpty():
        counts, merged = enlarged(nodes, graph, full, placed, threshold, keep)
        listed = listed.unionByName(counts).groupBy("node").agg(F.sum("links").alias("links"))
        if not merged.isEmpty():
            moved = components(merged, keep).select(F.col("node").alias("component"), F.col("component").alias("into"))
            placed = placed.join(moved, "component", "left").select("node", F.coalesce("into", "component").alias("component"))
    per_node = (nodes.join(listed, "node", "left").join(placed, "node", "left")
                .select("label", "size", "raw", (F.coalesce("links", F.lit(0)) + F.col("copies") - 1).alias("n_links"), F.coalesce("component", "node").alias("component_id")))
    at = rows.join(per_node, ["label", "size", "raw"]).select("id", "n_links", "component_id")
    out = ids.join(at, "id", "left").select(F.col("id").alias(id_column), F.coalesce("n_links", F.lit(0)).cast("long").alias("n_links"), F.coalesce("component_id", "id").alias("component_id"))
    return out.withColumn("kept", F.col(id_column) == F.col("component_id"))
