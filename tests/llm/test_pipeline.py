"""Each stage of the pipeline on its own input, against brute force."""

import re
from collections import defaultdict

import corpus_pipeline
from placematch.llm import bpe, pii
from placematch.llm.queries import vocabulary
from tests.llm.test_pair_operators import groups_of, sets_of
from tests.llm.test_text_operators import check_packing, learnt_plainly

SMALL = "/root/testdata/sf0.01"


def test_stages(spark, tmp_path):
    docs = spark.read.parquet(f"{SMALL}/documents.parquet")
    columns, read = docs.columns, []
    for name, stage in corpus_pipeline.STAGES:
        out = stage(spark, docs, SMALL)
        out.write.parquet(f"{tmp_path}/{name}")
        read.append((name, {r["doc_id"]: r for r in docs.collect()}, spark.read.parquet(f"{tmp_path}/{name}").collect()))
        docs = spark.read.parquet(f"{tmp_path}/{name}")
        assert name == "packing" or docs.columns == columns
    by = {name: (before, after) for name, before, after in read}
    quality = {r["doc_id"]: r["quality"] for r in spark.read.parquet(f"{SMALL}/labels.parquet").collect()}

    before, after = by["quality"]
    kept = {r["doc_id"] for r in after}
    good, bad = ([d for d in before if quality.get(d) == q] for q in (1, 0))
    assert sum(d in kept for d in good) > 0.97 * len(good) and sum(d in kept for d in bad) < 0.15 * len(bad)
    assert all(r["text"] == before[r["doc_id"]]["text"] for r in after)

    before, after = by["near_dedup"]
    ids = sorted(before)
    sets = sets_of([before[i]["text"] for i in ids], 5)
    inverted, links = defaultdict(list), []
    for i, s in enumerate(sets):
        shared = defaultdict(int)
        for x in s:
            for j in inverted[x]:
                shared[j] += 1
            inverted[x].append(i)
        links += [(i, j) for j, n in shared.items() if 100 * n >= 80 * (len(s) + len(sets[j]) - n)]
    assert {r["doc_id"] for r in after} == {ids[c] for c in groups_of(len(ids), links)}

    before, after = by["passages"]
    runs = defaultdict(set)
    for r in after:
        w = [x.lower() for x in re.findall(r"[^\x20\x09-\x0D]+", r["text"] or "")]
        for i in range(len(w) - 59):
            runs[tuple(w[i : i + 60])].add(r["doc_id"])
    assert sum(len(v) > 1 for v in runs.values()) <= 0.01 * len(runs)
    assert all(r["n_chars"] == len(r["text"]) for r in after if r["text"] != before[r["doc_id"]]["text"])

    before, after = by["pii"]
    assert {r["doc_id"] for r in after} == set(before)
    patterns = learnt_plainly([r["text"] for r in before.values()])
    for r in after:
        text = before[r["doc_id"]]["text"]
        found = [("id", s, e) for near, _, role, s, e in pii.entities(text) if role in (0, 1) and any(p in patterns for p in near)]
        assert pii.base_spans(r["text"]) == [] and (r["text"] == text) == (not pii.base_spans(text) and not found)
        assert r["text"] == pii.redacted(text, pii.base_spans(text) + found)

    before, after = by["packing"]
    own = bpe.load(vocabulary())
    check_packing(after, {i: own.encode(r["text"]) for i, r in before.items()})


def test_run(spark):
    rows = corpus_pipeline.run(spark, "/root/testdata/sf0.001").collect()
    assert rows and {"doc_id", "sequence_id", "ids_crc32"} <= set(rows[0].asDict())
    assert corpus_pipeline.ORACLE_SQL is None and 4 <= len(corpus_pipeline.STAGES) <= 5
