"""BPE, packing, quality, language and personal data: against the library, brute force and held-out labels."""

import re
import zlib
from collections import defaultdict

import numpy as np
import pytest

from placematch.llm import bpe, langid, packing, pii, quality
from placematch.llm.queries import op5_vector_packing, op6_fourier_quality, op7_byte_gru, op8_bootstrapped_pii, op9_queue_bpe, vocabulary

SMALL = "/root/testdata/sf0.01"
ODD = ["", "a", "<|endoftext|>x <|startoftext|>", "ΑΣ ΣΑΣ Straße İstanbul", "it's I'LL we've 12345 ½ ²", "a\x1cb\x1d c", "é ́x", "日本語 텍스트. x", "a., b ,, c. d", "x.", "5. 6, 7.\n", "a,\t b\x85c. \xa0d.", "w" * 300 + " z."]


@pytest.fixture(scope="module")
def library():
    from tokenizers import Tokenizer

    return Tokenizer.from_file(vocabulary())


def texts(spark, d=SMALL):
    return {r["doc_id"]: r["text"] for r in spark.read.parquet(f"{d}/documents.parquet").select("doc_id", "text").collect()}


def test_bpe_is_the_library_and_round_trips(spark, library):
    own = bpe.load(vocabulary())
    samples = ODD + list(texts(spark).values())[:200]
    for x in samples:
        ids = library.encode(x, add_special_tokens=False).ids
        assert own.encode(x) == ids and own.decode(ids) == library.decode(ids, skip_special_tokens=False)
    for x, ids in zip(samples, packing.LibraryIds(vocabulary())(samples)):
        assert ids.tolist() == own.encode(x)


def test_bpe_operator_and_digest(spark, odd_docs, no_docs, library):
    import hashlib

    got = {r["doc_id"]: r for r in op9_queue_bpe(spark, "/root/testdata/sf0.001").collect()}
    for i, t in texts(spark, "/root/testdata/sf0.001").items():
        ids = library.encode(t, add_special_tokens=False).ids
        assert got[i]["n_tokens"] == len(ids) and got[i]["ids_sha256"] == hashlib.sha256(np.array(ids, "<u4").tobytes()).hexdigest()
        assert got[i]["decoded_sha256"] == hashlib.sha256(library.decode(ids, skip_special_tokens=False).encode()).hexdigest()
    encoded = bpe.encode(odd_docs, vocabulary())
    assert encoded.count() == odd_docs.count() and bpe.encode(no_docs, vocabulary()).isEmpty()
    assert {r["text"] for r in bpe.decode(encoded.where("doc_id in (0, 1, 6)"), vocabulary()).collect()} == {""}


def check_packing(pieces, ids_of, limit=4096, segments=packing.SEGMENTS):
    by_doc, by_seq = defaultdict(list), defaultdict(list)
    for p in pieces:
        by_doc[p["doc_id"]].append(p)
        by_seq[p["sequence_id"]].append(p)
    assert by_doc.keys() == ids_of.keys()
    for d, ps in by_doc.items():
        want, at = [*ids_of[d], 2], 0
        for p in sorted(ps, key=lambda p: p["start"]):
            assert p["start"] == at and p["doc_tokens"] == len(want)
            assert p["ids_crc32"] == zlib.crc32(np.array(want[at : at + p["length"]], "<u4").tobytes())
            at += p["length"]
        assert at == len(want)
    for ps in by_seq.values():
        at = 0
        for p in sorted(ps, key=lambda p: p["offset"]):
            assert p["offset"] == at
            at += p["length"]
        assert at <= limit and len(ps) <= segments
    return 1 - sum(p["length"] for p in pieces) / (limit * len(by_seq))


def test_packing_keeps_each_id_once(spark):
    own = bpe.load(vocabulary())
    padding = check_packing(op5_vector_packing(spark, SMALL).collect(), {i: own.encode(t) for i, t in texts(spark).items()})
    assert padding < 0.03


def test_packer_holds_three_limits():
    r = np.random.default_rng(0)
    size = r.integers(1, 500, 400)
    loss = np.minimum(size, r.integers(0, 500, 400))
    p = packing.Packer(512, 5, 300, cut=False)
    fits = loss <= 300
    seqs, whole = [], p.pack(size[fits], loss[fits], True)
    for item, start, length, new in whole:
        if new:
            seqs.append([])
        seqs[-1].append(item)
        assert start == 0 and length == size[fits][item]
    assert sorted(i for s in seqs for i in s) == list(range(int(fits.sum())))
    assert all(sum(size[fits][s]) <= 512 and len(s) <= 5 and sum(loss[fits][s]) <= 300 for s in seqs)


def test_packing_of_odd_rows(spark, odd_docs, no_docs):
    rows = packing.pack_documents(odd_docs, vocabulary()).collect()
    assert sum(r["length"] for r in rows) == sum(r["doc_tokens"] for r in rows if r["start"] == 0)
    assert all(len(r["ids"]) == 4 * r["length"] for r in rows)
    assert packing.pack_documents(no_docs, vocabulary()).isEmpty()


def test_quality_on_held_out_rows(spark, odd_docs, no_docs):
    d = "/root/testdata/sf0.1"
    labels = {r["doc_id"]: r["quality"] for r in spark.read.parquet(f"{d}/labels.parquet").collect()}
    rows = op6_fourier_quality(spark, d).collect()
    held = [(r["score"], labels[r["doc_id"]], r["predicted"]) for r in rows if r["held_out"] and r["doc_id"] in labels]
    good, bad = [s for s, y, _ in held if y], [s for s, y, _ in held if not y]
    auc = np.mean([(g > b) + 0.5 * (g == b) for g in good for b in bad])
    assert auc > 0.97 and np.mean([p == y for _, y, p in held]) > 0.95
    assert all(0 <= r["score"] <= 1 for r in rows)
    labels_df = spark.createDataFrame([(2, 1, 0), (3, 0, 0), (3, 0, 0), (0, 1, 0), (None, 1, 0), (4, None, 0)], "doc_id long, quality int, toxic int")
    model = quality.fit(odd_docs, labels_df)
    assert quality.score(odd_docs, model).count() == odd_docs.count()
    nothing = quality.fit(no_docs, labels_df)
    assert {r["score"] for r in quality.score(odd_docs, nothing).collect()} == {0.5}
    assert quality.accepted(odd_docs, nothing, 0.4).columns == odd_docs.columns


def test_isotonic_is_monotone_and_pools():
    x, y = quality.isotonic(np.array([0.1, 0.2, 0.2, 0.3, 0.4]), np.array([0, 1, 0, 0, 1.0]))
    assert (np.diff(y) >= 0).all() and y[0] == 0 and y[-1] == 1 and np.interp(0.25, x, y) == pytest.approx(1 / 3)


def test_backpropagation_matches_differences():
    net = langid.Network(["a", "b", "c"], hidden=3)
    x, mask = langid.padded([b"abca", b"zy", b"qqqqq"])
    label = np.array([0, 1, 2])
    net.p = {k: v.astype(np.float64) for k, v in net.p.items()}
    _, g = net.gradients(x, mask, label)
    r = np.random.default_rng(0)
    for k in net.p:
        for _ in range(4):
            at = tuple(r.integers(0, n) for n in net.p[k].shape) if k[0] != "e" else (int(r.choice(x[mask])), int(r.integers(0, 9)))
            keep, eps = net.p[k][at], 1e-3
            net.p[k][at] = keep + eps
            up = net.gradients(x, mask, label)[0]
            net.p[k][at] = keep - eps
            down = net.gradients(x, mask, label)[0]
            net.p[k][at] = keep
            assert g[k][at] == pytest.approx((up - down) / (2 * eps), abs=2e-4)


def test_language_on_held_out_rows(spark, odd_docs, no_docs):
    d = "/root/testdata/sf0.1"
    lang = {r["doc_id"]: r["lang"] for r in spark.read.parquet(f"{d}/documents.parquet").select("doc_id", "lang").collect()}
    rows = op7_byte_gru(spark, d).collect()
    assert len(rows) == len(lang)
    assert np.mean([r["lang_pred"] == lang[r["doc_id"]] for r in rows if r["held_out"]]) > 0.98
    net = langid.fit(odd_docs, rounds=3)
    got = {(r["doc_id"], r["lang_pred"], r["score"]) for r in langid.predict(odd_docs, net).where("doc_id in (0, 1, 6)").collect()}
    assert got == {(0, "und", 0.0), (1, "und", 0.0), (6, "und", 0.0)}
    assert langid.fit(no_docs) is None and {r["lang_pred"] for r in langid.predict(odd_docs, None).collect()} == {"und"}


PATTERNS = {"email": r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+", "ip": r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)", "card": r"[0-9]([\x20-]?[0-9])+", "phone": r"\+[0-9][\x20().0-9-]+[0-9]"}


def plain_spans(text):
    out = []
    for kind, pattern in PATTERNS.items():
        for m in re.finditer(pattern, text or ""):
            digits = re.sub("[^0-9]", "", m[0])
            ok = {"email": True, "ip": kind != "ip" or all(int(p) <= 255 for p in m[0].split(".")), "card": 13 <= len(digits) <= 19 and pii.luhn(digits), "phone": 9 <= len(digits) <= 15}[kind]
            if ok:
                out.append((kind, m.start(), m.end()))
    return out


def test_base_spans_are_the_patterns(spark):
    r = np.random.default_rng(0)
    odd = ["".join(r.choice(list("ab1.@+- ()9%"), 60)) for _ in range(3000)] + ["a@b.c@d.e", "1.2.3.4.5.6.7.8", "+1+12345678 90", "x@y", "@a.b", "4111 1111 1111 1111 0", "é 1.2.3.4"]
    for t in odd + list(texts(spark).values()):
        assert pii.base_spans(t) == plain_spans(t)


def test_contexts_discover_unseen_identifiers(spark, odd_docs, no_docs):
    cards = [n for n in range(4000_0000_0000_0000, 4000_0000_0000_0200) if pii.luhn(str(n))][:12]
    rows = [(i, f"please write to box owner{i}@mail.example.org and member no {c} today") for i, c in enumerate(cards)]
    docs = spark.createDataFrame([*rows, (99, "the order list 77771234 is open"), (100, "kept member no QQ771234 here")], "doc_id long, text string")
    patterns = pii.learn(docs)
    assert [(r["pattern"], r["support"]) for r in patterns.collect()] == [("member no", 13)]
    got = {r["doc_id"]: r for r in pii.report(docs, patterns).collect()}
    assert "id:15:23" in got[100]["spans"] and got[99]["spans"] == "" and got[0]["n_email"] == 1 and got[0]["n_card"] == 1
    clean = {r["doc_id"]: r["text"] for r in pii.redact(docs, patterns).collect()}
    assert clean[100] == "kept member no [ID] here" and "[EMAIL]" in clean[0] and "[CARD]" in clean[0]
    assert pii.report(odd_docs, pii.learn(odd_docs)).count() == odd_docs.count() and pii.report(no_docs, pii.learn(no_docs)).isEmpty()
    assert pii.redact(odd_docs, None).columns == odd_docs.columns


def test_many_patterns_take_several_passes(spark, monkeypatch):
    monkeypatch.setattr(pii, "PATTERNS_AT_ONCE", 1)
    docs = spark.createDataFrame([(1, "card no ZZ991234 and ref no YY881234")], "doc_id long, text string")
    patterns = spark.createDataFrame([("card no",), ("ref no",), ("and ref",)], "pattern string")
    pii_rows = pii.spans(docs, patterns).collect()
    assert [(x["kind"], x["start"]) for x in pii_rows[0]["found"]] == [("id", 8), ("id", 28)]
    assert pii.redact(docs, patterns).first()["text"] == "card no [ID] and ref no [ID]"


def test_pii_query(spark):
    got = {r["doc_id"]: r for r in op8_bootstrapped_pii(spark, SMALL).collect()}
    for i, t in texts(spark).items():
        spans = plain_spans(t)
        assert [got[i][f"n_{k}"] for k in PATTERNS] == [sum(s[0] == k for s in spans) for k in PATTERNS]
        assert got[i]["spans"].startswith(",".join(f"{k}:{s}:{e}" for k, s, e in spans))


def test_drawn_segments_span_the_text():
    for n in (0, 1, 59, 60, 61, 119, 179, 1000):
        got = langid.drawn(list(range(n)), 60)
        assert len(got) == len(set(got)) == min(n, 60) and (n == 0 or (got[0], got[-1]) == (0, n - 1))


def learnt_plainly(all_texts, rounds=3, confident=0.8, support=5):
    """The pattern-instance graph in dictionaries."""
    graph, role, reach = defaultdict(set), {}, defaultdict(bool)
    for t in all_texts:
        for patterns, token, r, _, _ in pii.entities(t):
            for p in patterns:
                graph[p].add(token)
                reach[p] |= r in (0, 1)
    graph = {p: ts for p, ts in graph.items() if reach[p]}
    for t in all_texts:
        for patterns, token, r, _, _ in pii.entities(t):
            if any(p in graph for p in patterns):
                role[token] = max(role.get(token, -1), r)
    c = {t: float(r > 0) for t, r in role.items()}
    for i in range(rounds):
        scored = {p: (np.mean([c[t] for t in ts]), sum(c[t] >= confident for t in ts)) for p, ts in graph.items()}
        if i + 1 < rounds:
            wrong = defaultdict(lambda: 1.0)
            for p, (mean, n) in scored.items():
                if n >= support:
                    for t in graph[p]:
                        wrong[t] *= max(1 - mean, 1e-9)
            c = {t: 1 - wrong[t] if r == 0 else c[t] for t, r in role.items()}
    return {p: x for p, x in scored.items() if x[0] >= confident and x[1] >= support}


def test_found_identifiers_are_those_of_a_plain_graph_and_right(spark):
    all_texts = texts(spark)
    want = learnt_plainly(all_texts.values())
    docs = spark.read.parquet(f"{SMALL}/documents.parquet")
    patterns = pii.learn(docs)
    got = {r["pattern"]: (r["confidence"], r["support"]) for r in patterns.collect()}
    assert got.keys() == want.keys() and all(got[p] == pytest.approx(want[p]) for p in got)
    found, right = 0, 0
    for r in pii.report(docs, patterns).collect():
        t = all_texts[r["doc_id"]]
        own = [tuple(map(int, x.split(":")[1:])) for x in r["spans"].split(",") if x.startswith("id:")]
        assert own == [(s, e) for near, _, role, s, e in pii.entities(t) if role in (0, 1) and any(p in want for p in near)]
        found += len(own)
        right += sum(re.search(r"(token = \"|password=)$", t[:s]) is not None for s, e in own)
    assert found > 0 and right == found


def test_wildcards_reach_other_words(spark):
    keys = ["".join(f"{(i * 7919 + j * 104729) % 997:03x}" for j in range(14)) for i in range(8)]
    rows = [(i, f'set the word {i}\nsecret = "{k}" done') for i, k in enumerate(keys)] + [(50, "login passcode=ab12cd34ef done"), (51, "the code ab12cd34ef done"), (52, "ab12cd34ef"), (53, "x" * 500 + "=ab12cd34ef")]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    got = {r["doc_id"]: r["spans"] for r in pii.report(docs, pii.learn(docs)).collect()}
    assert all(got[i].startswith("id:") for i in range(8)) and got[50] == "id:15:25" and got[51] == got[52] == "" and got[53] == "id:501:511"


def test_redaction_with_clashing_names(spark):
    docs = spark.createDataFrame([(1, "mail a@b.org now", 16)] * 2 + [(None, None, None)], "doc_id long, text string, n_chars long").selectExpr("*", "'f' as found", "'b' as base", "1 as `a.b`", "2 as text_key", "3 as c0", "array(1) as spans_", "true as gone_")
    out = pii.redact(docs, pii.learn(docs))
    assert out.columns == docs.columns
    assert sorted(map(str, map(tuple, out.collect()))) == sorted(str((r[0], r[1] and "mail [EMAIL] now", *r[2:])) for r in docs.collect())
    assert pii.spans(docs, None, extra=("doc_id", "a.b", "found")).columns == ["doc_id", "a.b", "found", "text", "base", "found"]


def test_loss_limit_binds_apart_from_tokens(spark, library):
    """Prompts bear no loss: with a lower limit on loss, sequences keep both limits and pieces still cover each document."""
    docs = [(i, ("prompt words here " * (i % 7)).strip() + ("\n" if i % 3 else " ") + " ".join(f"w{j}" for j in range(i * 3 % 90))) for i in range(300)]
    rows = packing.pack_documents(spark.createDataFrame(docs, "doc_id long, text string"), vocabulary(), tokens=256, loss=160).collect()
    lead = {i: len(library.encode(t.split("\n")[0], add_special_tokens=False).ids) if "\n" in t else 0 for i, t in docs}
    by = defaultdict(list)
    for r in rows:
        assert r["loss"] == max(0, r["start"] + r["length"] - max(r["start"], lead[r["doc_id"]]))
        by[r["sequence_id"]].append(r)
    assert all(sum(r["length"] for r in rs) <= 256 and sum(r["loss"] for r in rs) <= 160 for rs in by.values())
    assert any(sum(r["length"] for r in rs) > 160 for rs in by.values())
    want = {i: len(library.encode(t, add_special_tokens=False).ids) + 1 for i, t in docs}
    assert {i: sum(r["length"] for r in rows if r["doc_id"] == i) for i in want} == want


def test_every_position_of_long_texts_is_labelled_and_pooled(spark):
    """Pooling in pieces side by side equals the mean over the positions of each text by itself, nearly that of one run
    over the whole text, and a document of two languages is labelled part by part."""
    docs = spark.read.parquet("/root/testdata/sf0.1/documents.parquet")
    net = langid.fit(docs, sample=600, rounds=250)
    by = defaultdict(list)
    for t, a in docs.where("lang is not null and n_chars between 600 and 3000").select("text", "lang").limit(400).toLocalIterator():
        by[a].append(t)
    (one, x), (two, y) = [(a, " ".join(ts[:3])) for a, ts in sorted(by.items()) if len(ts) >= 3][:2]
    some = [x + " " + y, x, "", None, "12 34", y * 2, "a"]
    got = langid.pooled(net, some)
    for t, p in zip(some, got):
        raw = langid.stream(t)
        if not raw:
            assert p.sum() == 0
            continue
        whole = net.positions(*langid.padded([raw]))[:, 0].mean(0)
        assert p.sum() == pytest.approx(1) and np.abs(p - whole).max() < 0.02
    row = langid.label_positions(spark.createDataFrame([(1, some[0])], "doc_id long, text string"), net).first()
    labels, half = np.frombuffer(row["labels"], np.uint8), len(langid.stream(x))
    assert len(labels) == len(row["read"]) == len(langid.stream(some[0]))
    assert (labels[:half] == net.languages.index(one)).mean() > 0.8 and (labels[half:] == net.languages.index(two)).mean() > 0.8
