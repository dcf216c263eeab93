"""Sharding, search, near-duplicates and passages against brute force, and with odd rows."""

import re
from collections import defaultdict
from pathlib import Path

import numpy as np
import pytest
from pyspark.sql import functions as F

from placematch.llm import minmax, nndescent, passages, sharding, shingles, vafile
from placematch.llm.common import Scratch
from placematch.llm.components import components
from placematch.llm.queries import op1_rendezvous, op10_min_max_hashing

SMALL = "/root/testdata/sf0.01"


def groups_of(n, links):
    root = list(range(n))

    def find(i):
        while root[i] != i:
            root[i] = root[root[i]]
            i = root[i]
        return i

    for a, b in links:
        a, b = sorted((find(a), find(b)))
        root[b] = a
    return [find(i) for i in range(n)]


# --- sharding

def test_key_decides_and_growth_moves_only_into_the_new_shard(spark):
    rows = op1_rendezvous(spark, SMALL).collect()
    assert {r["shard"] for r in rows} == set(range(8))
    assert all(r["grown_shard"] in (r["shard"], 8) for r in rows) and any(r["grown_shard"] == 8 for r in rows)
    for s in range(8):
        own = sorted(r["slot"] for r in rows if r["shard"] == s)
        assert own == list(range(len(own)))


def test_weights(spark):
    df = sharding.assign(spark.range(40_000), "id", [1.0, 2.0, 0.0, 5.0])
    n = {r["shard"]: r["count"] for r in df.groupBy("shard").count().collect()}
    assert 2 not in n and n[0] / 40_000 == pytest.approx(1 / 8, abs=0.01) and n[3] / 40_000 == pytest.approx(5 / 8, abs=0.015)
    heavier = sharding.assign(spark.range(40_000), "id", [1.0, 2.0, 0.0, 9.0]).withColumnRenamed("shard", "after")
    assert df.join(heavier, "id").where("shard <> after and after <> 3").isEmpty()
    with pytest.raises(ValueError):
        sharding.shard_of(F.col("id"), [0.0])


def test_sharding_odd_rows(spark, odd_docs, no_docs, tmp_path, monkeypatch):
    monkeypatch.setattr(sharding, "CHUNK", 2)
    many = odd_docs
    for _ in range(3):
        many = many.unionByName(many)
    rows = sharding.numbered(many, "doc_id", "text", [1.0] * 3, [1.0] * 4).collect()
    assert len(rows) == 8 * odd_docs.count()
    for s in {r["shard"] for r in rows}:
        own = sorted(r["slot"] for r in rows if r["shard"] == s)
        assert own == list(range(len(own)))
    assert {(r["size"], r["text_crc32"]) for r in rows if r["doc_id"] == 1} == {(1, 0)}
    assert sharding.numbered(no_docs, "doc_id", "text", [1.0]).isEmpty()
    sharding.write(odd_docs, str(tmp_path / "shards"), "doc_id", [1.0, 1.0])
    assert spark.read.parquet(str(tmp_path / "shards")).count() == odd_docs.count()


# --- search

def test_search_with_ties_and_odd_vectors(spark):
    r = np.random.default_rng(0)
    x = np.round(r.normal(size=(700, 6)), 1)
    x[100:400] = x[0]
    rows = [(i, [float(v) for v in x[i]]) for i in range(700)] + [(700, None), (701, [1.0, None] * 3), (702, [float("nan")] * 6), (703, [float("inf")] * 6), (704, []), (705, [1.0, 2.0]), (None, [1.0] * 6), (750, None), (800, [3e300] * 6), (850, [1.0, 2.0])]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<double>").selectExpr("*", "1 as score", "2 as id", "3 as v")
    got = defaultdict(list)
    for w in vafile.search(df.repartition(3), df.where("vec_id % 50 = 0")).orderBy("query_id", "rank").collect():
        got[w["query_id"]].append((w["vec_id"], w["score"]))
    q = {i: [int(np.floor(256 * v)) if v < 1e300 else 2**63 - 1 for v in e] for i, e in rows if i is not None and e and all(v is not None and np.isfinite(v) for v in e)}
    for i in (j for j in q if j % 50 == 0 and j < 800):
        want = sorted(((-sum(a * b for a, b in zip(q[i], q[j])), j) for j in q if j != i and j != 800 and len(q[j]) == len(q[i])))[:5]
        assert [(j, s) for j, s in got[i] if j != 800][:4] == [(j, -s) for s, j in want][:4]
    assert len(got[850]) == 1 and len(got[800]) == 5 and 700 not in got
    assert vafile.search(df.where("false"), df).isEmpty()


def test_bounds_spare_reading(spark):
    r = np.random.default_rng(1)
    top = vafile.TopK(np.array([0]), vafile.quantised(r.normal(size=(1, 16)), 256), 5)
    rows = vafile.quantised(r.normal(size=(4000, 16)), 256)
    top.block(np.arange(1, 4001), rows)
    exact = sorted(zip((-(rows @ top.q[0])).astype(int).tolist(), range(1, 4001)))[:5]
    assert top.best[0] == exact and top.read < 1000


# --- embeddings

def test_nn_descent_with_groups_and_odd_vectors(spark, monkeypatch):
    r = np.random.default_rng(2)
    monkeypatch.setattr(nndescent, "RUN", 32)
    x = r.normal(size=(900, 16))
    x[200:320] = x[0] + 0.05 * r.normal(size=(120, 16))
    x[400:420] = x[1]
    for i in range(500, 560, 2):
        x[i + 1] = x[i] + 0.15 * r.normal(size=16)
    label = (np.arange(900) % 3 == 0).astype(int)
    rows = [(i, [float(v) for v in x[i]], int(label[i])) for i in range(900)] + [(900, None, 1), (901, [0.0] * 16, 1), (902, [None] * 16, 1), (903, [float("nan")] * 16, 1), (904, [float(v) for v in x[0]], None), (905, [1.0], 1), (905, [1.0], 1), (None, [1.0], 1)]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<double>, label int").selectExpr("*", "1 as node", "2 as raw")
    log = []
    got = {w["vec_id"]: (w["n_links"], w["component_id"], w["kept"]) for w in nndescent.link(df, log=log).collect()}
    u = x / np.linalg.norm(x, axis=1, keepdims=True)
    links = (u @ u.T >= 0.93) & (label[:, None] == label[None]) & ~np.eye(900, dtype=bool)
    comp = groups_of(900, zip(*np.nonzero(links)))
    assert {i: got[i] for i in range(900)} == {i: (int(links[i].sum()), comp[i], comp[i] == i) for i in range(900)}
    assert all(got[i] == (0, i, True) for i in range(900, 906)) and len(got) == 906 and log
    assert nndescent.link(df.where("false")).isEmpty()


def test_links_between_saturated_groups(spark):
    r = np.random.default_rng(5)
    way = np.linalg.qr(r.normal(size=(64, 2)))[0].T
    x = np.concatenate([way[0] + s * 0.17 * way[1] + 0.005 * r.normal(size=(60, 64)) for s in (-1, 1)])
    u = x / np.linalg.norm(x, axis=1, keepdims=True)
    want = (u @ u.T >= 0.93).sum(1) - 1
    df = spark.createDataFrame([(i, [float(v) for v in x[i]], 0) for i in range(120)], "vec_id long, embedding array<double>, label int")
    got = {w["vec_id"]: (w["n_links"], w["component_id"]) for w in nndescent.link(df, threshold=0.93).collect()}
    assert (want == 119).all() and got == {i: (119, 0) for i in range(120)}


def test_audit_sees_nodes_without_edges(spark):
    raw = np.array([1.0, 0.0]).tobytes(), np.array([1.0, 0.01]).tobytes()
    nodes = spark.createDataFrame([(i, 0, 2, bytearray(x), 1) for i, x in enumerate(raw)], "node long, label long, size int, raw binary, copies long")
    assert nndescent.audit(nodes, spark.createDataFrame([], nndescent.EDGE), 0.93) == (2, 0)


# --- near-duplicate texts

def sets_of(texts, size):
    out = []
    for t in texts:
        w = re.findall(r"[^\x20\x09-\x0D]+", "".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in t or ""))
        out.append(frozenset(tuple(w[i : i + size]) for i in range(max(1, len(w) - size + 1))) if w else frozenset())
    return out


def brute_components(ids, sets, percent=80):
    links = [(i, j) for i in range(len(ids)) for j in range(i) if sets[i] and sets[j] and 100 * len(sets[i] & sets[j]) >= percent * len(sets[i] | sets[j])]
    comp = groups_of(len(ids), links)
    return {ids[i]: ids[c] for i, c in enumerate(comp)}


@pytest.mark.parametrize("size", [2, 5])
def test_min_max_components_are_exact(spark, size, monkeypatch):
    monkeypatch.setattr(minmax, "BLOCK", 8)
    r = np.random.default_rng(size)
    base = [f"w{i}" for i in r.integers(0, 5000, 60)]
    texts = [" ".join(base)] * 3 + ["", None, " \n", "One", "one", "ONE two"]
    for _ in range(90):
        w = list(base)
        for k in r.integers(0, 60, r.integers(0, 6)):
            w[k] = f"x{r.integers(0, 10**6)}"
        texts.append(" ".join(w))
    texts += [" ".join(f"y{i}" for i in r.integers(0, 200, 40)) for _ in range(60)]
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    sets = sets_of(texts, size)
    want = brute_components(list(range(len(texts))), sets)
    got = {w["doc_id"]: w for w in minmax.link(df, size).collect()}
    assert {i: got[i]["component_id"] for i in want} == want
    assert all(got[i]["n_shingles"] == len(sets[i]) and got[i]["kept"] == (want[i] == i) for i in want)
    assert {w["doc_id"] for w in minmax.keep_one(df, size=size).collect()} == {i for i in want if want[i] == i}


def test_min_max_query_and_odd_rows(spark, odd_docs, no_docs):
    rows = {w["doc_id"]: w["text"] for w in spark.read.parquet(f"{SMALL}/documents.parquet").collect()}
    ids = sorted(rows)
    sets = sets_of([rows[i] for i in ids], 2)
    inverted, links = defaultdict(list), []
    for i, s in enumerate(sets):
        shared = defaultdict(int)
        for x in s:
            for j in inverted[x]:
                shared[j] += 1
            inverted[x].append(i)
        links += [(i, j) for j, n in shared.items() if 100 * n >= 80 * (len(s) + len(sets[j]) - n)]
    comp = groups_of(len(ids), links)
    assert {w["doc_id"]: w["component_id"] for w in op10_min_max_hashing(spark, SMALL).collect()} == {ids[i]: ids[c] for i, c in enumerate(comp)}
    out = minmax.link(odd_docs).collect()
    assert len(out) == odd_docs.count() and {w["component_id"] for w in out if w["doc_id"] in (3, 4)} == {3}
    assert [w["kept"] for w in out if w["doc_id"] is None] == [True]
    assert minmax.keep_one(odd_docs).columns == odd_docs.columns and minmax.link(no_docs).isEmpty()


def bytes_under(path):
    return sum(p.stat().st_size for p in Path(re.sub("^file:/*", "/", path)).rglob("*.parquet"))


def test_signatures_go_once_they_are_used(spark, monkeypatch):
    made = []
    monkeypatch.setattr(minmax, "Scratch", lambda *a: made.append(Scratch(*a)) or made[-1])
    docs = spark.createDataFrame([(i, " ".join(f"w{i}x{j}" for j in range(20))) for i in range(2000)], "doc_id long, text string")
    out = minmax.link(docs)
    assert bytes_under(made[0].base) < 2000 * 120  # a signature and its bands' keys have 432 bytes
    assert out.where("kept").count() == 2000


def test_components(spark):
    links = spark.createDataFrame([(i, i + 1) for i in range(40)] + [(90, 80), (80, 90)], "a long, b long")
    assert {w["node"]: w["component"] for w in components(links, Scratch(spark, "t")).collect()} == {**{i: 0 for i in range(41)}, 80: 80, 90: 80}
    assert components(links.where("false"), Scratch(spark, "t")).isEmpty()


# --- passages

def test_windows_cover_each_subsequence_once():
    r = np.random.default_rng(0)
    for _ in range(200):
        lens, t = r.integers(0, 25, r.integers(1, 6)), int(r.integers(1, 7))
        ends = np.r_[0, np.cumsum(lens)]
        h = r.integers(1, 12, ends[-1]).astype(np.uint64) << np.uint64(50)
        got = [((i, j), c) for a, c, b in zip(*passages.compact_windows(h, t, ends)) for i in range(a, c + 1) for j in range(c, b + 1) if j - i + 1 >= t]
        want = {(i, j): i + int(np.argmin(h[i : j + 1])) for s, e in zip(ends[:-1], ends[1:]) for i in range(s, e) for j in range(i + t - 1, e)}
        assert len(got) == len(want) and dict(got) == want
        whole = passages.compact_windows(h[: lens[0]], t)
        assert len(whole[0]) <= max(0, 2 * lens[0])


def test_shingles_of_many_are_those_of_each():
    texts = [[f"w{i * k}".encode() for i in range(n)] for k, n in enumerate((0, 3, 5, 40, 4, 9))]
    flat, ends = shingles.shingles_of_all(texts, 5)
    for k, ws in enumerate(texts):
        assert flat[ends[k] : ends[k + 1]].tolist() == (shingles.shingles(ws, 5).tolist() if len(ws) >= 5 else [])


def test_planted_passages(spark):
    r = np.random.default_rng(3)
    word = lambda: f"v{r.integers(0, 10**7)}"
    planted = [[word() for _ in range(n)] for n in (50, 60, 120)]
    rows, holds = [], defaultdict(list)
    for d in range(60):
        ws = [word() for _ in range(r.integers(60, 200))]
        if d % 3 == 0:
            k = d // 3 % 3
            p = list(planted[k])
            if d % 2 and k:
                p[20] = word()  # a near copy
            at = int(r.integers(0, len(ws)))
            ws[at:at] = p
            holds[k].append(d)
        rows.append((d, " ".join(ws)))
    rows += [(70, " ".join(planted[0][:40])), (71, None), (72, ""), (None, rows[0][1])]
    df = spark.createDataFrame(rows, "doc_id long, text string").selectExpr("*", "1 as key", "2 as fn")
    found = passages.find(df).collect()
    assert {w["doc_id"] for w in found} | {w["keeper_id"] for w in found} == {d for ds in holds.values() for d in ds}
    assert {w["doc_id"] for w in found} >= {d for ds in holds.values() for d in ds[1:]}
    texts = dict(rows)
    for w in found:
        own, kept = (t.split()[s:e] for t, s, e in ((texts[w["doc_id"]], w["start_word"], w["end_word"]), (texts[w["keeper_id"]], w["keeper_start"], w["keeper_end"])))
        a, b = ({tuple(x[i : i + 5]) for i in range(len(x) - 4)} for x in (own, kept))
        assert len(own) >= 50 and w["similarity"] == pytest.approx(len(a & b) / len(a | b)) and w["similarity"] >= 0.8
    left = {w["doc_id"]: w["text"] for w in passages.remove(df).collect()}
    for k, ds in holds.items():
        assert left[ds[0]] == texts[ds[0]]
        assert all(len(left[d].split()) <= len(texts[d].split()) - 50 for d in ds[1:])
    assert all(left[d] == t for d, t in texts.items() if d not in {x for v in holds.values() for x in v})


def test_passages_that_the_first_document_of_a_key_does_not_hold(spark):
    r = np.random.default_rng(7)
    word = lambda: f"u{r.integers(0, 10**7)}"
    line = [word() for _ in range(30)]  # all documents hold it, and every key of it is the first document's
    left, right = [[word() for _ in range(40)] for _ in range(2)]
    near = [list(left), list(left)]
    near[0][33], near[1][33] = word(), word()
    own = lambda n: [word() for _ in range(n)]
    rows = [own(80) + line + own(80), own(80) + left + line + right + own(80), own(80) + near[0] + line + right + own(80), own(60) + near[1] + line + own(70)]
    rows += [own(50) + line + own(50) for _ in range(20)]
    df = spark.createDataFrame([(i, " ".join(w)) for i, w in enumerate(rows)], "doc_id long, text string")
    assert {w["doc_id"] for w in passages.find(df).collect()} == {2, 3}


def test_open_windows_meet_all_earlier_documents(spark, tmp_path):
    columns = "key long, doc_id long, l int, c int, r int, halves int, part int"
    rows = [(8 * k + fn, d, 0, 30, 60, 0, 0) for d in range(5) for k, fn in ((1, 0), (2, 1))] + [(24, 5, 0, 30, 60, 0, 0), (24, 6, 0, 30, 60, 0, 0)]
    found = spark.createDataFrame([(2, 10, 90, 0, 10, 90, 1.0)], passages.PASSAGE)
    met = passages._rest(spark.createDataFrame(rows, columns), found, 5, 2, Scratch(spark, "t")).collect()
    assert {(w["a"], w["b"]) for w in met} == {(a, b) for b in (1, 3, 4) for a in range(b)}
    assert {w["fn"] for w in met} == {0, 1}


def test_passages_of_odd_rows(spark, odd_docs, no_docs):
    twice = odd_docs.unionByName(odd_docs.where("doc_id = 2").withColumn("doc_id", F.lit(9).cast("long")))
    found = passages.find(twice).collect()
    assert {(w["doc_id"], w["keeper_id"]) for w in found} == {(9, 2)} and sum(w["end_word"] - w["start_word"] for w in found) >= 30_000
    assert 9 not in {w["doc_id"] for w in passages.remove(twice).collect()}
    assert passages.find(no_docs).isEmpty() and passages.remove(no_docs).isEmpty()
    assert passages.remove(odd_docs).columns == odd_docs.columns
    assert passages.cut("a b  c d", [(1, 2), (1, 3)]) == "a d"


def planted_links(spark, label="a"):
    """Groups of near copies, larger than a list, spread over rows whose starts see only a few others."""
    r = np.random.default_rng(17)
    base = r.normal(size=(40, 24))
    x = np.concatenate([base[i] + r.normal(size=(n, 24)) * 0.12 for i, n in enumerate([150, 60, *[4] * 38])])
    u = x / np.linalg.norm(x, axis=1, keepdims=True)
    links = (u @ u.T >= 0.93) & ~np.eye(len(x), dtype=bool)
    return links, spark.createDataFrame([(i, [float(v) for v in x[i]], label) for i in range(len(x))], "vec_id long, embedding array<double>, label string")


def test_the_descent_finds_what_starts_miss(spark):
    links, df = planted_links(spark)
    want = {i: (int(n), c) for i, (n, c) in enumerate(zip(links.sum(1), groups_of(len(links), zip(*np.nonzero(links)))))}
    few = dict(tables=1, run=3, attempts=1, least=0.0)
    got = lambda **k: {w["vec_id"]: (w["n_links"], w["component_id"]) for w in nndescent.link(df, **few | k).collect()}
    none, some = got(rounds=0), got(rounds=10)
    right = lambda x: sum(x[i] == w for i, w in want.items())
    assert right(none) < 0.25 * len(want) and right(some) > 0.75 * len(want)
    with pytest.raises(ValueError, match="audit"):
        nndescent.link(df, rounds=0, tables=1, run=3, attempts=1)
    log = []
    assert {w["vec_id"]: (w["n_links"], w["component_id"]) for w in nndescent.link(df, log=log).collect()} == want
    assert log[-1][0] == log[-1][1] > 0


def test_search_is_exact_to_the_last_rank(spark, monkeypatch):
    """All ranks against brute force with integers: ties, repeated rows, several query blocks, wide numbers on both sides."""
    monkeypatch.setattr(vafile, "QUERY_BLOCK", 3)
    r = np.random.default_rng(4)
    x = np.round(r.normal(size=(500, 8)) * r.choice([0.01, 1, 40], size=(500, 1)), 2)
    x[200:260] = x[50]
    rows = [(i, [float(v) for v in x[i]]) for i in range(500)] + [(600, [3e300] + [1.0] * 7), (601, [-2e12] * 8), (602, [1.0, 2.0]), (650, [5.0, 1.0]), (77, [float(v) for v in x[77]])]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<double>")
    got = defaultdict(list)
    for w in vafile.search(df.repartition(4), df.where("vec_id % 50 = 0")).orderBy("query_id", "rank").collect():
        got[w["query_id"]].append((w["vec_id"], w["score"]))
    q = [(i, [int(np.floor(256 * v)) for v in e]) for i, e in rows]
    for i, a in q:
        if i % 50 == 0:
            want = sorted((-max(-(2**63), min(2**63 - 1, sum(s * t for s, t in zip(a, b)))), j) for j, b in q if j != i and len(b) == len(a))[:5]
            assert got[i] == [(j, -s) for s, j in want]
    assert got.keys() == {i for i, _ in q if i % 50 == 0}


def test_removal_and_dedup_with_clashing_names(spark):
    text = " ".join(f"word{i}" for i in range(60))
    docs = spark.createDataFrame([(1, text, len(text)), (2, text + " tail", len(text) + 5), (3, "other", 5), (None, None, None)], "doc_id long, text string, n_chars long").selectExpr("*", "array(1) as spans_", "true as gone_", "1 as `a.b`", "2 as own_", "3 as c0")
    out = passages.remove(docs)
    assert out.columns == docs.columns and {r["doc_id"]: (r["text"], r["n_chars"], r["a.b"]) for r in out.collect()} == {1: (text, len(text), 1), 2: ("tail", 4, 1), 3: ("other", 5, 1), None: (None, None, 1)}
    kept = minmax.keep_one(docs)
    assert kept.columns == docs.columns and {r["doc_id"] for r in kept.collect()} == {1, 3, None}


def test_open_windows_of_large_groups_meet_all_earlier_documents(spark, monkeypatch):
    """Passages are found without neighbours in large groups too (first documents of a run may find these already)."""
    monkeypatch.setattr(passages, "SMALL", 2)
    monkeypatch.setattr(passages, "_neighbours", lambda rows, reach: rows.where("false").selectExpr("doc_id as a", "doc_id as b", "fn", "lr as a_lr", "lr as b_lr"))
    r = np.random.default_rng(7)
    word = lambda: f"u{r.integers(0, 10**7)}"
    own = lambda n: [word() for _ in range(n)]
    line, left, right = own(30), own(40), own(40)
    near = [list(left), list(left)]
    near[0][33], near[1][33] = word(), word()
    rows = [own(80) + line + own(80), own(80) + left + line + right + own(80), own(80) + near[0] + line + right + own(80), own(60) + near[1] + line + own(70)]
    rows += [own(50) + line + own(50) for _ in range(20)]
    df = spark.createDataFrame([(i, " ".join(w)) for i, w in enumerate(rows)], "doc_id long, text string")
    assert {w["doc_id"] for w in passages.find(df).collect()} == {2, 3}


def test_rarest_shingles_of_a_run_meet_all_that_have_most_of_it():
    r = np.random.default_rng(5)
    often = r.integers(0, 9, passages.BUCKETS)
    for _ in range(200):
        t = int(r.integers(9, 47))
        s = r.integers(0, 2**63, int(r.integers(t, 3 * t)), np.uint64) * np.uint64(2)
        at = int(r.integers(0, len(s)))
        chosen = passages._rarest(s, np.array([at]), t, often)
        start = int(r.integers(max(0, at - t + 1), min(at, len(s) - t) + 1))
        run = np.delete(s[start : start + t], r.choice(t, t // 9, replace=False))
        assert len(np.intersect1d(chosen, run)) > 0


def test_passages_within_longer_ones_are_one_row(spark):
    row = lambda d, s, e, k: (d, s, e, k, s, e, 1.0)
    found = [row(5, 0, 100, 1), row(5, 10, 70, 2), row(5, 0, 100, 3), row(5, 80, 150, 2), row(3, 0, 100, 1), row(9, 0, 60, 8), row(9, 0, 50, 7), row(9, 0, 50, 5), row(5, 0, 100, 1)]
    got = passages.maximal(spark.createDataFrame(found, passages.PASSAGE)).collect()
    plain = {(w["doc_id"], w["start_word"], w["end_word"], w["keeper_id"]) for w in got}
    assert len(got) == len(plain) == 6
    assert plain == {(5, 0, 100, 1), (5, 80, 150, 2), (3, 0, 100, 1), (9, 0, 60, 8), (9, 0, 50, 7), (9, 0, 50, 5)}


def test_texts_go_to_their_pairs_smaller_than_their_shingles(spark):
    r = np.random.default_rng(9)
    rows = [" ".join(f"word{r.integers(0, 300)}" for _ in range(2000)) for _ in range(4)]
    rows[1] = rows[0].upper().replace(" ", "\n")
    rows[3] = f"{rows[3]} {rows[2]}"
    docs = spark.createDataFrame(list(enumerate(rows)), "doc_id long, text string")
    pairs = spark.createDataFrame([(a, b, [[0, passages.WHOLE, 0, passages.WHOLE]]) for a, b in ((0, 1), (0, 2), (2, 3))], "a long, b long, regions array<array<int>>")
    keep = Scratch(spark, "t")
    found = passages._confirmed(docs, pairs, 5, 46, 80, keep).collect()
    assert {(w["doc_id"], w["start_word"], w["end_word"], w["keeper_id"], w["keeper_start"], w["keeper_end"]) for w in found} == {(1, 0, 2000, 0, 0, 2000), (3, 2000, 4000, 2, 0, 2000)}
    assert bytes_under(keep.base) < 8 * 10_000 / 2


def test_a_word_said_again_and_again_has_few_windows(spark):
    """Before, each place of such a run headed a window of its own, about 290 here for each hash function."""
    own = lambda k: [f"u{k}x{i}" for i in range(60)]
    rows = [own(0) + ["the"] * 300 + own(1), own(2) + ["the"] * 200, own(3) + ["the"] * 40 + own(4), ["the"] * 400 + own(5)]
    df = spark.createDataFrame([(i, " ".join(w)) for i, w in enumerate(rows)], "doc_id long, text string")
    got = passages.windows(df, 5, 46, 4).collect()
    assert len(got) <= 4 * sum(2 * 120 // 46 + 4 for _ in rows)
    for d, (s, e) in enumerate(((60, 355), (60, 255), (60, 95), (0, 395))):
        of = [w for w in got if w["doc_id"] == d and w["c"] in (s, e)]
        assert all(w["l"] <= s and w["r"] >= e for w in of) and (d == 2 or {w["c"] for w in of} == {s, e})
    found = {(w["doc_id"], w["start_word"], w["end_word"], w["keeper_id"]) for w in passages.find(df).collect()}
    assert found == {(1, 60, 260, 0), (3, 0, 400, 0)}


def test_a_repeated_shingle_is_a_passage_within_a_stretch_that_is_not_alike():
    r = np.random.default_rng(3)
    x, own = (r.integers(0, 2**63, n, np.uint64) for n in (10, 100))
    said = np.full(60, 5, np.uint64)
    a, b = np.r_[x, own, said], np.r_[x, said]
    assert passages.passages_of(a, lambda i, j: b[i:j], [(0, passages.WHOLE, 0, passages.WHOLE)], 46, 80) == [(10, 70, 110, 170, 1.0)]


def test_shingles_by_bytes_are_equal_where_words_are():
    texts = ["", " ", "A b\tC  d\x0be f", "a B c D e F", "x" * 300 + " a b c d e", "a b c d\u00a0e", "e d c b a b c d e", "ab c d e f a bc d e f"]
    texts += [" ".join("abc"[i % 3] * (i % 5 + 1) for i in range(k, k + 40)) for k in range(9)]
    for part in (texts, [], [""]):
        got, ends = shingles.shingles_of_texts([t.encode() for t in part], 5)
        want, same = shingles.shingles_of_all([shingles.words(t) for t in part], 5)
        assert ends.tolist() == same.tolist() and len(got) == len(want)
        assert len({*zip(got.tolist(), want.tolist())}) == len({*got.tolist()}) == len({*want.tolist()})
