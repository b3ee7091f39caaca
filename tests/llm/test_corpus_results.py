"""Results of the corpus queries against brute force, exact recomputation and held-out accuracy."""

import collections
import hashlib
import itertools
import math
import re
import zlib

import numpy as np
import pytest
from pyspark.sql import functions as F

from dictspan.llm import blocks, decontaminate, langid, licenses, lm_score, mixing, ngram_trie, pii, simhash, substrings, toxicity
from dictspan.llm.embeddings import near_vectors, op4_embedding_near_dedup

SMALL = "/root/testdata/sf0.01"


@pytest.fixture(scope="module")
def docs(spark):
    return {r.doc_id: r.text for r in spark.read.parquet(f"{SMALL}/documents.parquet").select("doc_id", "text").collect()}


def least_labels(near):
    label = np.arange(len(near))
    while True:
        new = np.array([label[n].min() for n in near])
        if (new == label).all():
            return label
        label = new


def test_cover_meets_every_pair():
    assert all(any(set(c) <= set(five) for c in simhash.COVER) for five in itertools.combinations(range(8), 5))


@pytest.mark.parametrize("limit", [simhash.POSTING_LIMIT, 1])
def test_op1_equals_brute_force(spark, docs, limit):
    import xxhash

    got = {r.id: r for r in simhash.near_duplicates(spark.read.parquet(f"{SMALL}/documents.parquet"), posting_limit=limit).collect()}
    ids = sorted(docs)
    marks = []
    for d in ids:
        w = docs[d].encode().lower().split()
        shingles = [b" ".join(w[i : i + 3]) for i in range(max(1, len(w) - 2))] if w else []
        h = [xxhash.xxh64_intdigest(s, 42) for s in shingles]
        marks.append(sum(1 << b for b in range(64) if 2 * sum(x >> b & 1 for x in h) > len(h)))
    f = np.array(marks, np.uint64)
    label = least_labels([np.flatnonzero(np.bitwise_count(f ^ x) <= 3) for x in f])
    assert [got[d].fp % 2**64 for d in ids] == marks
    assert [got[d].component for d in ids] == [ids[k] for k in label]


def test_dense_postings_are_connected(spark):
    rng = np.random.default_rng(3)
    base = int(rng.integers(0, 2**62))
    fps = sorted({base ^ sum(1 << int(b) for b in rng.choice(64, 4, replace=False)) for _ in range(300)} | {base})
    f = np.array(fps, np.uint64)
    want = least_labels([np.flatnonzero(np.bitwise_count(f ^ x) <= 3) for x in f])
    frame = spark.createDataFrame([(int(np.int64(np.uint64(x))),) for x in fps], "fp long")
    signed = f.astype(np.int64)
    for limit in (simhash.POSTING_LIMIT, 20):
        links = simhash.near_links(frame, posting_limit=limit).collect()
        place = {int(x): i for i, x in enumerate(signed)}
        near = [[i] for i in range(len(f))]
        for r in links:
            assert bin((r.a ^ r.b) & (2**64 - 1)).count("1") <= 3
            near[place[r.a]].append(place[r.b])
            near[place[r.b]].append(place[r.a])
        assert (least_labels([np.array(n) for n in near]) == want).all()


def test_op2_finds_passages_with_errors(spark):
    rng = np.random.default_rng(1)
    words = ["".join(rng.choice(list("etaoinshr"), rng.integers(2, 9))) for _ in range(4000)]
    items = [(i, " ".join(words[40 * i : 40 * i + 40])) for i in range(6)]
    filler = " ".join(words[1000:2000])
    damaged = list(items[2][1])
    for at in range(15, len(damaged), 40):
        damaged[at] = "#"
    rows = [(1, filler + " " + items[0][1].upper() + " " + filler), (2, filler), (3, items[1][1][60:200]), (4, filler + "".join(damaged)), (5, items[3][1][:30]), (6, items[4][1].replace(" ", "\n"))]
    found = {(r.id, r.item) for r in decontaminate.leaks(spark.createDataFrame(rows, "doc_id long, text string"), spark.createDataFrame(items, "item_id long, text string")).collect()}
    assert found == {(1, 0), (3, 1), (4, 2), (6, 4)}


def test_op2_finds_pieces_at_borders_and_in_chunks(spark, monkeypatch):
    rng = np.random.default_rng(2)
    items = [(i, "".join(rng.choice(list("abcdefg "), 150))) for i in range(8)]
    rows = [(i, "".join(rng.choice(list("hijk "), 400 * i)) + t) for i, t in items]
    monkeypatch.setattr(decontaminate, "PIECE", 500)
    monkeypatch.setattr(decontaminate, "CHUNK", 700)
    found = {(r.id, r.item) for r in decontaminate.leaks(spark.createDataFrame(rows, "doc_id long, text string"), spark.createDataFrame(items, "item_id long, text string")).collect()}
    assert found == {(i, i) for i in range(8)}


def test_op2_finds_quotes_anywhere_wrapped_text_and_short_items(spark, monkeypatch):
    rng = np.random.default_rng(3)
    item = "".join(rng.choice(list("abcdefg "), 300)).replace("  ", "ab").strip().ljust(300, "a")
    least = 48
    items = [(1, item), (2, "What is the capital of Peru?"), (3, "Art 7"), (4, " \n ")]
    rows = [(1, "xyz " + item[10:134] + " xyz")] + [(100 + s, "hi " + item[s : s + least] + "jk") for s in range(300 - least + 1)]
    rows += [(2, item.replace(" ", " \n\t\t    ")), (3, "so, what is  the\ncapital of peru? lima"), (4, "see art 7."), (5, "dart 7 or art 77"), (6, " " * 700 + "hi jk" + " " * 700 + "art 7" + "x")]
    want = {(1, 1), (2, 1), (3, 2), (4, 3)} | {(r[0], 1) for r in rows if r[0] >= 100}
    for piece in (1 << 18, 500):
        monkeypatch.setattr(decontaminate, "PIECE", piece)
        found = {(r.id, r.item): r.at for r in decontaminate.leaks(spark.createDataFrame(rows, "doc_id long, text string"), spark.createDataFrame(items, "item_id long, text string")).collect()}
        assert set(found) == want and found[4, 3] == 4 and found[3, 2] == 4


def test_op2_has_every_exact_passage(spark, docs):
    bench = {r.item_id: r.text for r in spark.read.parquet(f"{SMALL}/benchmark.parquet").collect()}
    found = {(r.doc_id, r.item_id) for r in decontaminate.op2_decontaminate(spark, SMALL).collect()}
    assert found == {(d, i) for d, t in docs.items() for i, b in bench.items() if b in t}


def test_op3_held_out_accuracy(spark):
    got = {r.doc_id: r for r in toxicity.op3_toxicity(spark, SMALL).collect()}
    rows = [(got[r.doc_id], r.toxic) for r in spark.read.parquet(f"{SMALL}/labels.parquet").collect()]
    held = [(g.predicted, y) for g, y in rows if g.held_out]
    assert all(g.held_out == (zlib.crc32(str(g.doc_id).encode()) % 5 == 0) for g, _ in rows)
    assert np.mean([p == y for p, y in held]) > 0.93


def test_op4_equals_brute_force(spark):
    rng = np.random.default_rng(5)
    centres = rng.normal(size=(30, 16))
    x = np.concatenate([centres[rng.integers(0, 30, 900)] + 0.15 * rng.normal(size=(900, 16)), rng.normal(size=(100, 16))])
    frame = spark.createDataFrame([(i, v.tolist()) for i, v in enumerate(x)], "vec_id long, embedding array<double>")
    got = sorted(near_vectors(frame).collect())
    u = x / np.linalg.norm(x, axis=1, keepdims=True)
    near = u @ u.T >= 0.9
    links = near.sum(1) - 1
    assert sum(r.n_links for r in got) >= 0.99 * links.sum() and all(r.n_links <= k for r, k in zip(got, links))
    label = least_labels([np.flatnonzero(n) for n in near])
    assert np.mean([r.component == k for r, k in zip(got, label)]) > 0.97
    assert op4_embedding_near_dedup(spark, SMALL).where("not kept").count() == 0


def unit(v):
    return v / np.linalg.norm(v, axis=-1, keepdims=True)


@pytest.mark.parametrize("exact, values, group", [(True, 64 * 1500, 4096), (False, 1 << 22, 4096), (False, 1 << 22, 100)])
def test_op4_in_a_crowd(spark, monkeypatch, exact, values, group):
    """A crowd of cosine 0.8 hides pairs from the passes; whatever way is taken, links and components hold."""
    from dictspan.llm import embeddings

    monkeypatch.setattr(embeddings, "CHUNK_VALUES", values)
    monkeypatch.setattr(embeddings, "GROUP", group)
    rng = np.random.default_rng(6)
    crowd = 2 * unit(rng.normal(size=64)) + unit(rng.normal(size=(4000, 64)))
    pairs = crowd[:200] + 0.8 * unit(rng.normal(size=(200, 64)))
    hot = unit(rng.normal(size=64)) + 0.15 * unit(rng.normal(size=(600, 64)))
    x = np.concatenate([crowd, pairs, hot, hot[:5], rng.normal(size=(1000, 64))])
    got = sorted(near_vectors(spark.createDataFrame([(i, v.tolist()) for i, v in enumerate(x)], "vec_id long, embedding array<double>").repartition(3), exact=exact).collect())
    near = unit(x) @ unit(x).T >= 0.9
    label, links = least_labels([np.flatnonzero(n) for n in near]), near.sum(1) - 1
    found = np.array([r.n_links for r in got])
    assert (found <= links).all() and found[4200:4805].tolist() == links[4200:4805].tolist()
    if exact:
        assert (found == links).all()
    assert found[:4200].sum() >= 0.95 * links[:4200].sum()
    assert np.mean([r.component == k for r, k in zip(got, label)]) > 0.98


def test_op4_recall_of_lone_pairs(spark):
    rng = np.random.default_rng(4)
    x = unit(rng.normal(size=(12_000, 64)))
    angle = np.arccos(rng.uniform(0.901, 0.93, 2000))[:, None]
    other = unit(rng.normal(size=(2000, 64)))
    other = unit(other - (other * x[:2000]).sum(1, keepdims=True) * x[:2000])
    y = np.concatenate([x, np.cos(angle) * x[:2000] + np.sin(angle) * other])
    frame = spark.createDataFrame([(i, v.tolist()) for i, v in enumerate(y)], "vec_id long, embedding array<double>")
    got = near_vectors(frame).where("id < 2000").selectExpr("sum(n_links) as n").first().n
    assert got >= 0.97 * 2000


EMAIL = re.compile(r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+")
IP = re.compile(r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)")
CARD = re.compile(r"[0-9]([\x20-]?[0-9])+")
PHONE = re.compile(r"\+[0-9][\x20().0-9-]+[0-9]")


def plain_spans(t):
    digits = lambda s: re.sub("[^0-9]", "", s)
    out = [(m.start(), 0, m.end()) for m in EMAIL.finditer(t)]
    out += [(m.start(), 1, m.end()) for m in IP.finditer(t) if all(int(p) <= 255 for p in m.group().split("."))]
    out += [(m.start(), 2, m.end()) for m in CARD.finditer(t) if 14 <= len(digits(m.group())) <= 19 and pii.luhn(digits(m.group()))]
    out += [(m.start(), 3, m.end()) for m in PHONE.finditer(t) if 10 <= len(digits(m.group())) <= 15]
    return sorted(out)


def test_op5_base_spans(spark, docs):
    odd = ["a@b.c@d.e", "x@@y.z", ".@a-.b", "1.2.3.4.5.6.7.8", "0001.2.3.4", "256.1.1.1", "+1 (2) 345-6789 0", "+1+23456789012", "4111 1111-1111 1111 1", "1" * 40, "a@b", "é@b.co", "x" * 5000 + "@", "1." * 500]
    assert [pii.base_spans(t) for t in odd] == [plain_spans(t) for t in odd]
    got = {r.doc_id: r for r in pii.op5_pii(spark, SMALL).collect()}
    for d, t in docs.items():
        base = plain_spans(t)
        text = ",".join(f"{pii.KINDS[k]}:{a}:{b}" for a, k, b in base)
        assert got[d].base_sha256 == hashlib.sha256(text.encode()).hexdigest()
        assert [got[d][f"n_{k}"] for k in pii.KINDS] == [sum(s[1] == i for s in base) for i in range(4)]
        assert not text or set(text.split(",")) <= set(got[d].spans.split(","))


def test_op5_gradients_hold():
    rng = np.random.default_rng(0)
    p = {k: v.astype(np.float64) for k, v in pii.initial(4, 1).items()}
    codes, y = rng.integers(0, 130, (6, 4)), np.array([[0, 1, 2, 2, 0, 0], [1, 2, 0, 3, 4, 0], [0, 0, 0, 0, 0, 0], [7, 8, 8, 0, 5, 6]]).T
    _, g = pii.gradients(p, codes, y)
    for k in p:
        at = (1, codes[2, 1]) if k.startswith("x") else (1, 0)
        p[k][at] += 1e-5
        up = pii.gradients(p, codes, y)[0]
        p[k][at] -= 2e-5
        down = pii.gradients(p, codes, y)[0]
        p[k][at] += 1e-5
        assert abs(g[k][at] - (up - down) / 2e-5) < 1e-7


def test_op5_windows_and_bounds_change_nothing():
    """The bound that skips the search is exact, and labels do not depend on the texts beside."""
    rng = np.random.default_rng(3)
    p = pii.initial(6, 2)
    p["t"] = rng.normal(0, 1, p["t"].shape).astype(np.float32)
    p["o"] *= 6
    trans, texts = pii.transitions(p), ["".join(rng.choice(list("ab1@ .é"), int(n))) for n in rng.integers(0, 700, 40)]
    e = pii.emissions(p, rng.integers(0, 130, (30, 500)))
    e[:, 1:] -= rng.random(500).astype(np.float32) * 20
    quiet = pii.quiet(trans, e)
    assert 0 < quiet.sum() < 500 and (pii.viterbi(trans, e)[:, quiet] == 0).all()
    finder = pii.Finder(p)
    strip = lambda spans: [s[:3] for s in spans]
    alone = [strip(finder.proposals([t])[0]) for t in texts]
    assert sum(map(len, alone)) > 10 and [strip(s) for s in finder.proposals(texts)] == alone


@pytest.fixture(scope="module")
def finder(docs):
    return pii.trained(sorted(t for d, t in docs.items() if t and len(t) < 20_000 and d % 3 == 0))


def test_op5_network_adds_spans_that_patterns_miss(docs, finder):
    rng = np.random.default_rng(8)
    for kind in range(4):
        w, held = pii.Writer(np.random.default_rng(50 + kind)), []
        for _ in range(200):
            head, s = " ".join(w.word() for _ in range(4)), w.personal(kind, False)
            held.append((f"{head} {s} {w.word()}", [(len(head) + 1, kind, len(head) + 1 + len(s))]))
        precision, recall, n = pii.added_quality(finder, held)
        assert n > 100 and precision > 0.9 and recall > 0.4, (kind, precision, recall)
    texts = [t for d, t in docs.items() if t and d % 3]
    base = [pii.base_spans(t) for t in texts]
    precision, recall, n = pii.added_quality(finder, [pii.respelled(t, b, rng) for t, b in zip(texts, base)])
    assert n > 20 and precision > 0.95 and recall > 0.7
    # clean texts stay as they are
    assert sum(map(len, finder.added(texts, base))) <= len(texts) // 100


def license_rules(par):
    """(predicted family, probability, similarity) of a paragraph in Python."""
    classes, weights, intercepts = licenses.model()
    w = licenses.words(par)
    z = np.array(intercepts)
    for g in licenses.grams(w):
        z = z + np.array(weights.get(g, [0.0] * len(classes)))
    probability = np.exp(z - z.max())
    probability /= probability.sum()
    best = classes[int(z.argmax())]
    mine = licenses.word_pairs(w)
    share = max((len(mine & licenses.word_pairs(t.split())) / len(licenses.word_pairs(t.split())) for t in licenses.templates().get(best, [])), default=0)
    return best, probability.max(), share


HELD_OUT = {  # wordings and layouts that no training frame has
    "Distributed under the MIT License": "mit",
    "License: MIT": "mit",
    "SPDX-License-Identifier: Apache-2.0": "apache-2.0",
    "GNU GPL v3 or later": "gpl",
    "The MIT License (MIT)": "mit",
    "made available under the terms of the Mozilla Public License, v. 2.0": "mpl",
    "This package is covered by the BSD 3-Clause License.": "bsd",
    "All content is shared under CC BY-SA 4.0 unless noted": "cc-by-sa",
    "This library may be used under the GNU Lesser General Public License as above": "lgpl",
    "// Permission is hereby granted, free of charge, to any person obtaining a copy\n// of this software and associated documentation files (the \"Software\"), to deal\n// in the Software without restriction": "mit",
    " * Redistribution and use in source and binary forms, with or without\n * modification, are permitted provided that the following conditions are met:": "bsd",
    "I renewed my driver's license yesterday": "unknown",
    "Copyright dispute, permission denied!": "unknown",
    "licensed under the Foobarian Sunshine License": "unknown",
    "das Haus mit dem roten Dach": "none",
}


def test_op6_equals_the_rules_in_python(spark):
    pars = [t for ts in licenses.templates().values() for t in ts[::3]] + [p for p in HELD_OUT if "\n" not in p]
    got = {r.par: r for r in licenses.classified_paragraphs(spark.createDataFrame([(p,) for p in pars], "par string")).collect()}
    for p in pars:
        best, probability, share = license_rules(p)
        accepted = best != licenses.UNKNOWN and probability >= licenses.ACCEPT
        assert got[p].family == (best if accepted else licenses.UNKNOWN) and abs(got[p].probability - probability) < 1e-9
        assert abs(got[p].share - share) < 1e-9 and got[p].confirmed == (accepted and share >= licenses.CONFIRM)
    plan = licenses.op6_license_scan(spark, SMALL)._jdf.queryExecution().toString()
    assert not re.search("Python|Pandas|Arrow|MapIn", plan)


def test_op6_names_held_out_wordings(spark):
    rows = [(i, f"Some prose first.\n{p}\nAnd a line after.") for i, p in enumerate(HELD_OUT)]
    got = {r.id: r for r in licenses.scan_licenses(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    wrong = [(p, got[i].license) for i, (p, want) in enumerate(HELD_OUT.items()) if got[i].license != want]
    assert not wrong
    assert sum(got[i].n_confirmed > 0 for i, want in enumerate(HELD_OUT.values()) if want not in ("unknown", "none")) >= 8
    many = [(1, "The MIT License\n\nLicensed under the Apache License, Version 2.0.\nReleased under the MIT License."), (2, "License: MIT\n" + "Licensed under CC BY-NC 4.0.\n" * 2), (3, "the MIT License\nApache License 2.0")]
    got = {r.id: r for r in licenses.scan_licenses(spark.createDataFrame(many, "doc_id long, text string")).collect()}
    assert [(got[i].license, got[i].n_candidates, got[i].families) for i in (1, 2, 3)] == [("mit", 3, "apache-2.0,mit"), ("cc-by-nc", 3, "cc-by-nc,mit"), ("apache-2.0", 2, "apache-2.0,mit")]


def test_op6_classifier_on_held_out_examples():
    rows = licenses.examples(99)[::7]
    said = [license_rules(" ".join(w)) for w, _ in rows]
    right = sum((b if p >= licenses.ACCEPT else licenses.UNKNOWN) == y for (b, p, _), (_, y) in zip(said, rows))
    assert right / len(rows) > 0.9


@pytest.mark.parametrize("small", [False, True])
def test_op7_equals_brute_force(spark, docs, monkeypatch, small):
    if small:
        monkeypatch.setattr(blocks, "BLOCK_BYTES", 200_000)
        monkeypatch.setattr(substrings, "SHARD_ENTRIES", 20_000)
    got = {r.doc_id: r for r in substrings.op7_substring_dedup(spark, SMALL).collect()}
    first, words = {}, {d: docs[d].encode().split() for d in sorted(docs)}
    for d, w in words.items():
        for i in range(len(w) - 12):
            first.setdefault(tuple(w[i : i + 13]), d)
    for d, w in words.items():
        gone = np.zeros(len(w), bool)
        for i in range(len(w) - 12):
            if first[tuple(w[i : i + 13])] < d:
                gone[i : i + 13] = True
        kept = b" ".join(x for x, g in zip(w, gone) if not g)
        assert (got[d].n_words, got[d].n_removed, got[d].kept_sha256) == (len(w), int(gone.sum()), hashlib.sha256(kept).hexdigest())


def test_op7_more_levels_change_nothing(spark):
    frame = spark.read.parquet(f"{SMALL}/documents.parquet")
    a, b = (sorted(substrings.repeated_words(frame, levels=k).collect()) for k in (1, 4))
    assert a == b and substrings.lengths(13, 4) == [2, 4, 7, 13]


def test_trie_round_trip(tmp_path):
    rng = np.random.default_rng(1)
    grams = sorted({tuple(int(x) for x in rng.integers(0, 40, 3)) for _ in range(3000)})
    ones = sorted({g[:1] for g in grams})
    twos = sorted({g[:2] for g in grams})
    place1, place2 = {g: i for i, g in enumerate(ones)}, {g: i for i, g in enumerate(twos)}
    deeper = [(np.array([place1[g[:1]] for g in twos]), np.array([g[1] for g in twos], np.uint64), np.ones(len(twos))), (np.array([place2[g[:2]] for g in grams]), np.array([g[2] for g in grams], np.uint64), np.ones(len(grams)))]
    ngram_trie.NgramTrie.write(str(tmp_path / "t"), np.array([g[0] for g in ones], np.uint64), np.full(len(ones), 100, np.uint64), deeper, (5.0, 5.0))
    trie = ngram_trie.NgramTrie.open(str(tmp_path / "t"))
    nodes = trie.lookup(np.array([g[0] for g in ones], np.uint64), [d[:2] for d in deeper])
    assert [n.tolist() for n in nodes] == [list(range(len(x))) for x in (ones, twos, grams)]
    ask = [(1, 2, 99), (77, 0, 0), grams[5], (grams[5][0], 77, 0)]  # unknown word, context, none, middle
    got = trie.lookup(np.array([a[0] for a in ask], np.uint64), [(np.arange(4), np.array([a[k] for a in ask], np.uint64)) for k in (1, 2)])
    assert got[2].tolist() == [-1, -1, 5, -1] and got[0][1] == -1 and got[1][3] == -1
    for top, n in ((2**50, 5000), (2**64 - 1, 70_000), (300, 200), (3 * 10**5, 3 * 10**5)):
        values = np.unique(rng.integers(0, top, n, dtype=np.uint64))
        e = ngram_trie.EliasFano.build(values)
        assert (e.at(np.arange(e.n)) == values).all() and (e.find(values) == np.arange(e.n)).all()
        other = np.setdiff1d(rng.integers(0, top, n, dtype=np.uint64), values)
        assert (e.find(other) == -1).all()
        at = rng.integers(0, e.n, 300)
        assert (e.find(values[at], at, at + 1) == at).all() and (e.find(values[at], at + 1, e.n) == -1).all()
    empty = ngram_trie.EliasFano.build(np.zeros(0, np.uint64))
    assert empty.find(np.array([3], np.uint64)).tolist() == [-1]


@pytest.mark.parametrize("small", [False, True])
def test_op8_counts_and_scores(spark, docs, monkeypatch, small):
    if small:
        monkeypatch.setattr(lm_score, "BLOCK_BYTES", 300_000)
        monkeypatch.setattr(lm_score, "SHARD_ENTRIES", 20_000)
    got = {r.doc_id: r for r in lm_score.op8_lm_score(spark, SMALL).collect()}
    words = {d: t.encode().lower().split() + [None] for d, t in docs.items()}
    counts = [collections.Counter() for _ in range(3)]
    for d, w in words.items():
        if zlib.crc32(str(d).encode()) % 7 != 2:
            for k in range(3):
                counts[k].update(zip(*(w[i:] for i in range(k + 1))))
    n, v = sum(counts[0].values()), len(counts[0])
    worst = 0.0
    for d, w in words.items():
        base = score = 0.0
        for i, x in enumerate(w):
            c = counts[0][(x,)]
            p = (c + 1) / (n + v + 1)
            base += math.log10(p)
            for k in (1, 2):
                if i >= k:
                    h = tuple(w[i - k : i])
                    c = counts[k - 1][h]
                    p = counts[k][(*h, x)] / (c + lm_score.MU[k - 1]) + lm_score.MU[k - 1] / (c + lm_score.MU[k - 1]) * p
            score += math.log10(p)
        r = got[d]
        assert abs(base - r.base_score) < 1e-6 * abs(base) and r.n_known == sum(counts[0][(x,)] > 0 for x in w)
        assert (r.n_tokens, r.train_tokens) == (len(w), n)
        worst = max(worst, abs(score - r.score) / len(w))
    assert worst < 0.03  # 8-bit codes
    held = [r for r in got.values() if r.held_out]
    assert sum(r.score for r in held) > sum(r.base_score for r in held)


def test_op9_held_out_accuracy_and_gradients(spark):
    rows = spark.read.parquet(f"{SMALL}/documents.parquet").select("doc_id", "lang").collect()
    lang = {r.doc_id: r.lang for r in rows}
    held = [r for r in langid.op9_language_id(spark, SMALL).collect() if r.held_out]
    assert np.mean([r.lang_pred == lang[r.doc_id] for r in held]) > 0.97
    rng = np.random.default_rng(0)
    p = {k: v.astype(np.float64) for k, v in langid.initial(3, 4, 1).items()}
    codes, weight, y = rng.integers(0, 256, (6, 5)), np.ones((6, 5)), rng.integers(0, 3, 5)
    _, g = langid.gradients(p, codes, weight, y)
    for k in p:
        at = (1, codes[2, 1]) if k.startswith("x") else (1, 0)
        p[k][at] += 1e-3
        up = langid.gradients(p, codes, weight, y)[0]
        p[k][at] -= 2e-3
        down = langid.gradients(p, codes, weight, y)[0]
        p[k][at] += 1e-3
        assert abs(g[k][at] - (up - down) / 2e-3) < 1e-4


def test_op10_targets_and_flow(spark):
    rows = mixing.op10_mix_sources(spark, SMALL).collect()
    again = mixing.op10_mix_sources(spark, SMALL).collect()
    assert sorted(rows) == sorted(again)
    source = {r.doc_id: r.source for r in spark.read.parquet(f"{SMALL}/documents.parquet").select("doc_id", "source").collect()}
    sums = collections.defaultdict(lambda: [0, 0])
    for r in rows:
        assert r.taken in (0, r.size, 2 * r.size)
        sums[source[r.doc_id]][0] += r.size
        sums[source[r.doc_id]][1] += r.taken
    targets = {source[r.doc_id]: r.target for r in rows}
    most = max(r.size for r in rows)
    assert all(abs(sums[s][1] - targets[s]) <= most for s in sums)
    assert abs(sum(targets.values()) - 1.5 * sum(x for x, _ in sums.values())) < 1e-6 * sum(x for x, _ in sums.values())
    assert all(targets[s] <= 2 * sums[s][0] + 1e-9 for s in sums)


def test_flow_of_overlapping_sources():
    # the shared pattern must serve b, as a has its own words; nothing is repeated
    flow = mixing.min_cost_flow([10, 10], [[0], [0, 1]], [10, 10], 2)
    assert flow == [{0: 10}, {0: 0, 1: 10}]
    flow = mixing.min_cost_flow([10, 4], [[0], [1]], [5, 8], 2)
    assert flow == [{0: 5}, {1: 8}]
    assert [float(x) for x in mixing.water_fill([10, 100], [5, 1], 60, 2)] == [20.0, 40.0]


DOCS = "doc_id long, text string, lang string, source string, n_chars long"


def test_one_row_of_each_group_stays_whatever_the_ids(spark):
    a, b, c = ("alpha beta gamma delta epsilon " * 8).strip(), "one two three four five six seven", "eight nine ten eleven twelve thirteen"
    rows = [(1, a, "en", "x", 1), (2, a, "en", "x", 1), (2, b, "en", "x", 1), (3, c, "en", "x", 1), (3, a.upper(), "en", "x", 1), (3, c, "en", "y", 2), (None, b, "en", "x", 1), (None, "words of a row without an id", "en", "x", 1)]
    docs = spark.createDataFrame(rows, DOCS)
    kept = [sorted(map(tuple, simhash.one_of_each(d).select("doc_id", "text").collect(), ), key=str) for d in (docs, docs.repartition(5))]
    assert kept[0] == kept[1] == sorted([(1, a), (2, b), (3, c), (None, rows[-1][1])], key=str)


def test_rows_are_judged_one_by_one(spark):
    bench = spark.createDataFrame([(1, "the secret question of the benchmark is asked only once here"), (2, "2+2=4")], "item_id long, text string")
    rows = [(1, "clean text", "en", "x", 1), (1, "we saw The secret question of the benchmark is asked only once here too", "en", "x", 1), (None, "so 2+2=4 it is", "en", "x", 1), (None, None, "en", "x", 1), (2, "12+2=43", "en", "x", 1)]
    docs = spark.createDataFrame(rows, DOCS)
    kept = decontaminate.without_leaks(docs, bench)
    assert kept.columns == docs.columns
    assert sorted(map(tuple, kept.collect()), key=str) == sorted([rows[0], rows[3], rows[4]], key=str)


def test_op2_survives_one_gram_repeated(spark):
    bench = spark.createDataFrame([(1, "=" * 1000), (2, "=-" * 400)], "item_id long, text string")
    found = decontaminate.leaks(spark.createDataFrame([(1, "=" * 1_000_000), (2, "-=" * 2000)], "doc_id long, text string"), bench).collect()
    assert {(r.id, r["item"]) for r in found} == {(1, 1), (2, 2)} and all(r.edits == 0 for r in found)


@pytest.mark.parametrize("ids", ["none", "three", "equal rows"])
def test_op10_meets_targets_without_ids(spark, ids):
    if ids == "equal rows":
        mixed = spark.range(3000).select(F.lit(None).cast("long").alias("doc_id"), F.lit("a b c d e f g").alias("text"), F.when(F.col("id") % 3 == 0, "x").otherwise("y").alias("source"))
    else:
        mixed = spark.read.parquet(f"{SMALL}/documents.parquet").withColumn("doc_id", F.lit(None).cast("long") if ids == "none" else F.col("doc_id") % 3)
    out = mixing.mixed_documents(mixed)
    sums = out.groupBy("target", "source_size").agg(F.sum("taken").alias("taken"), F.max("size").alias("size"), F.max(F.col("taken") - 2 * F.col("size")).alias("over")).collect()
    assert out.count() == mixed.count() and all(r.over <= 0 for r in sums)
    assert all(abs(r.taken - r.target) <= r["size"] for r in sums)


def test_foreign_texts_are_told_from_the_learned_languages(spark):
    docs = spark.read.parquet(f"{SMALL}/documents.parquet")
    strange = ["Это совершенно обычный русский текст о погоде и о природе " * 3, "Αυτό είναι ένα απλό ελληνικό κείμενο για τον καιρό " * 3, "这是一段关于天气和自然的普通中文文本" * 6, "qxz vkj wqp zzxv kjq xwvz pqkj vxzq wkjq zxcv qpwk " * 4, "def f(x): return {x[0]: 3*y for y in z} # == != 0x3f &amp; " * 4]
    rows = spark.createDataFrame([(10**6 + i, t, None, "s", len(t)) for i, t in enumerate(strange)], docs.schema)
    found = langid.identify(docs.union(rows), docs).select("id", "foreign").collect()
    assert all(r.foreign > 0.75 for r in found if r.id >= 10**6)
    assert all(r.foreign < 0.75 for r in found if r.id < 10**6)
