import random

import pytest
from pyspark.sql import functions as F

from dictspan.operators import baselines as B
from dictspan.operators import metrics as M
from dictspan.operators import partition as P
from dictspan.operators import segindex as I
from dictspan.operators import weights as W
from dictspan.operators.extract import collected, extract_with, search, work_counters
from dictspan.plans.extractor import DictionaryExtractor, choose, extract
from dictspan.sources.fixtures import FIXTURES, sliced
from dictspan.sources.tables import chunk_documents, validate_dictionary
from tests.reference import matches

COLUMNS = ["doc_id", "entity_id", "start", "length", "span", "dist"]
# an invented example, checked by brute force
TEXT = "the red harbour line runs past stonebrige market, greenvale mill and stonebridge mills; harbor lne closed."
NAMES = ["harbor line", "stonebridge", "stonebridge mill", "greenvale mill", "greenfield mill"]


def rows(frame):
    return sorted(tuple(r) for r in frame.select(*COLUMNS).collect())


def frames(spark, docs, entities):
    return spark.createDataFrame(docs, "doc_id long, text string"), spark.createDataFrame(entities, "entity_id long, entity string")


@pytest.fixture(scope="module")
def example(spark):
    return frames(spark, [(1, TEXT)], list(enumerate(NAMES, 1)))


@pytest.mark.parametrize("tau,total,per_entity,even,best,nodes", [(1, 18, [2, 6, 5, 5, 0], 10, 9, 55), (2, 54, [10, 18, 13, 13, 0], 21, 16, 53), (3, 114, [26, 38, 25, 25, 0], 32, 24, 51)])
def test_worked_example(example, tau, total, per_entity, even, best, nodes):
    docs, entities = example
    found = rows(extract(docs, entities, tau))
    assert found == matches([(1, TEXT)], list(enumerate(NAMES, 1)), tau) and len(found) == total
    assert [sum(r[1] == e for r in found) for e in range(1, 6)] == per_entity
    weights = W.weights_shared(docs, entities, tau).cache()
    index = I.build_segment_index(entities, tau)
    assert M.candidates_from_weights(index, weights).first()["candidates"] == even
    assert P.split_dp(entities, weights, tau).agg(F.sum("seg_weight")).first()[0] == best
    assert I.trie_nodes(index).count() == nodes
    assert work_counters(docs, collected(index, tau), extension="plain").first()["candidates"] == even


def test_optimal_plan_weights(example):
    docs, entities = example
    plan = P.split_dp(entities, W.weights_shared(docs, entities, 2), 2)
    assert [r["plan_weight"] for r in M.plan_weights(plan).orderBy("entity_id").collect()] == [4, 5, 4, 3, 0]


def test_all_methods_agree_on_random_texts(spark):
    rng = random.Random(7)
    pick = lambda lo, hi: "".join(rng.choice("abé") for _ in range(rng.randint(lo, hi)))
    docs = [(i, pick(0, 40)) for i in range(6)] + [(6, None), (7, "")]
    entities = [(i, pick(4, 8)) for i in range(5)] + [(5, "aaaaaa"), (6, "aaaaaa")]
    d, e = frames(spark, docs, entities)
    for tau in (0, 2):
        want = matches(docs, entities, tau)
        for name, method in B.methods().items():
            if tau == 0 and name.startswith("neighborhoods"):
                continue
            assert rows(method(d, e, tau)) == want, name
        for policy in ("weighted", "document", "sampled"):
            assert rows(extract(d, e, tau, policy)) == want, policy


@pytest.mark.parametrize("piece", [16, 64])
def test_borders_of_pieces_lose_nothing(spark, monkeypatch, piece):
    from dictspan.operators import extract as X

    rng = random.Random(8)
    docs = [(1, "".join(rng.choice("ab") for _ in range(300)))]
    entities = [(1, "abbaab"), (2, "bbbbab"), (3, "aaaa")]
    want = matches(docs, entities, 2)
    d, e = frames(spark, docs, entities)
    index = X.collected(I.build_segment_index(e, 2), 2)
    real = X.pieces_of
    monkeypatch.setattr(X, "pieces_of", lambda t, h, limit=piece: real(t, h, limit))
    for extension in ("plain", "subtrie", "shared"):
        assert rows(X.reconciled(X.kernel_matches(d, index, "automaton", extension))) == want


def test_chunks_cover_the_text(spark):
    text = "".join(chr(97 + i % 26) for i in range(1000)) + "𝒜b"
    d, _ = frames(spark, [(1, text), (2, ""), (3, None)], [])
    got = chunk_documents(d, 64, 10).orderBy("core_start").collect()
    assert "".join(r.chunk[r.lead : r.lead + r.core_len] for r in got) == text
    assert all(r.chunk == text[max(0, r.core_start - 11) : r.core_start - 1 + r.core_len + 10] for r in got)


def test_special_characters_and_edges(spark):
    docs = [(1, "a%b_c.d\\e\tf\ng"), (2, "abc"), (3, "ab")]
    entities = [(1, "%b_c."), (2, "\\e\tf"), (3, "abc")]
    d, e = frames(spark, docs, entities)
    for s, x in (("automaton", "shared"), ("walk", "plain"), ("join", "plain")):
        assert rows(extract_with(d, I.build_segment_index(e, 1), 1, s, x)) == matches(docs, entities, 1)


def test_short_entities(spark):
    d, e = frames(spark, [(1, "ab cab")], [(1, "a"), (2, "cab"), (3, None)])
    with pytest.raises(ValueError):
        validate_dictionary(e, 1)
    assert rows(extract(d, e, 1, short="drop")) == matches([(1, "ab cab")], [(2, "cab")], 1)
    assert rows(extract(d, e, 1, short="scan")) == matches([(1, "ab cab")], [(1, "a"), (2, "cab")], 1)


def test_weights_and_deepest_matches(spark, example):
    docs, entities = example
    lists = [sorted(tuple(r) for r in W.weights_shared(docs, entities, 2, s).select("gram", "weight").collect()) for s in ("join", "automaton")]
    assert lists[0] == lists[1]
    for gram, n in lists[0][:50]:
        assert n == sum(TEXT.startswith(gram, i) for i in range(len(TEXT)))
    deepest = W.deepest_matches(docs, entities, 2).collect()
    grams = {x[i : i + k] for x in NAMES for k in range(1, 15) for i in range(len(x) - k + 1)}
    assert all(TEXT[r.start - 1 : r.start - 1 + r.depth] in grams and TEXT[r.start - 1 : r.start + r.depth] not in grams or r.start - 1 + r.depth == len(TEXT) or r.depth == 14 for r in deepest)


def test_enumeration_equals_dynamic_programming(spark, example):
    docs, entities = example
    weights = W.weights_shared(docs, entities, 2).cache()
    a = {r.entity_id: r.plan_weight for r in P.split_enumerate(entities, weights, 2).collect()}
    for m in P.METHODS:
        assert a == {r.entity_id: r.plan_weight for r in M.plan_weights(P.split_dp(entities, weights, 2, m)).collect()}
    assert P.check_split(P.apply_split(entities, P.split_dp(entities, weights, 2)), entities, 2).count() == 0


def test_extractor_and_planner(spark, example):
    docs, entities = example
    x = DictionaryExtractor(2, "weighted").fit(entities)
    assert rows(x.transform(docs)) == rows(extract(docs, entities, 2))
    assert "policy: weighted" in x.explain(docs)
    assert choose(docs, entities, 2).policy == "weighted"


def test_index_is_saved_for_one_tau(spark, example, tmp_path):
    docs, entities = example
    index = I.build_segment_index(entities, 2)
    I.save_index(index, str(tmp_path), 2, "even")
    again = I.load_index(spark, str(tmp_path), 2)
    assert rows(extract_with(docs, again, 2)) == rows(extract_with(docs, index, 2))
    with pytest.raises(ValueError):
        I.load_index(spark, str(tmp_path), 3)


@pytest.mark.parametrize("key,docs,ents,tau", [("s", "doc_id % 20 = 0", "entity_id % 7 = 0", 2), ("u", "doc_id < 2", "entity_id < 20", 2), ("c", "doc_id < 6", "entity_id < 12", 2), ("lp", "length(text) < 150", "entity_id % 10 = 3", 2)])
def test_methods_agree_on_slices_of_the_fixtures(spark, tiny, key, docs, ents, tau):
    f = sliced(FIXTURES[key], docs, ents)
    d, e = f.documents(spark, tiny).cache(), f.entities(spark, tiny).cache()
    want = rows(B.brute_force(d, e, tau))
    for name in ("plain", "shared", "subtrie", "plain, relational", "grams, q=3"):
        assert rows(B.methods()[name](d, e, tau)) == want, name
    assert rows(extract(d, e, tau, "weighted")) == want


def test_plans_have_no_cartesian_product(spark, example):
    docs, entities = example
    for s, x in (("automaton", "shared"), ("join", "plain")):
        plan = extract_with(docs, I.build_segment_index(entities, 2), 2, s, x)._jdf.queryExecution().toString()
        assert "CartesianProduct" not in plan and "BroadcastNestedLoopJoin" not in plan


def test_search_methods_agree(spark, example):
    docs, entities = example
    index = I.build_segment_index(entities, 2)
    hits = [sorted(tuple(r) for r in search(docs, index, 2, m).collect()) for m in ("walk", "automaton", "join")]
    assert hits[0] == hits[1] == hits[2] and len(hits[0]) > 0


@pytest.mark.parametrize("rows_that_travel", [0, 200_000])
def test_search_by_join_keeps_hits_in_their_task(spark, monkeypatch, rows_that_travel):
    from dictspan.sources import tables

    docs = [(1, "abcabcabdabcabe"), (2, "xabcabcz" * 80), (3, ""), (4, None), (5, "abcab")]
    entities = [(k, w) for k, w in enumerate(("abcabcabd", "abcabdabcabe", "abcabcxxabcabz", "bcabzzabcabc", "abcabcabcabcab"))]
    d, e = frames(spark, docs, entities)
    index = I.build_segment_index(e, 1)
    segs = {r.seg for r in index.collect()}
    assert len({s[:4] for s in segs}) < len(segs)  # heads are shared
    monkeypatch.setattr(tables, "TRAVEL_ROWS", rows_that_travel)
    found = search(d, index, 1, "join")
    want = sorted((i, p + 1, len(s), s) for i, t in docs for s in segs for p in range(len(t or "")) if t.startswith(s, p))
    assert sorted(tuple(r) for r in found.collect()) == want
    assert ("hashpartitioning(doc_id" in found._jdf.queryExecution().executedPlan().toString()) == (rows_that_travel == 0)


def test_search_by_join_takes_each_row_for_itself(spark):
    d, e = frames(spark, [(1, "a stonebridge"), (1, "a stonebridge"), (1, "stonebridge")], [(1, "stonebridge")])
    index = I.build_segment_index(e, 1)
    hits = [sorted(tuple(r) for r in search(d, index, 1, m).collect()) for m in ("automaton", "join")]
    assert hits[0] == hits[1] and len(hits[0]) == 6


def test_recall_of_exact_lookup_is_lower(spark, example):
    docs, entities = example
    r = M.recall_precision(B.exact_extract(docs, entities), extract(docs, entities, 2)).first()
    assert r.precision == 1.0 and r.recall < 0.1


def test_rows_made_from_documents_are_never_broadcast(spark, tmp_path):
    d, e = frames(spark, [(i, TEXT) for i in range(3)], list(enumerate(NAMES, 1)))
    d.write.parquet(str(tmp_path / "docs"))
    d = spark.read.parquet(str(tmp_path / "docs"))  # a few kB, which Spark takes for the size of all rows made from it
    for name in ("brute force", "plain, relational", "probe substrings", "grams, q=2", "neighborhoods", "span join"):
        plan = B.methods()[name](d, e, 2)._jdf.queryExecution().executedPlan().toString()
        assert "BuildLeft" not in plan, name
    assert "BuildLeft" not in W.weights_shared(d, e, 1, "join")._jdf.queryExecution().executedPlan().toString()


@pytest.mark.parametrize("piece", [5, 16, 64])
def test_documents_are_reconciled_where_they_are(spark, monkeypatch, piece):
    from dictspan.operators import extract as X

    rng = random.Random(9)
    docs = [(i, "".join(rng.choice("ab") for _ in range(n))) for i, n in enumerate((90, 3, 200, 0, 16))]
    entities = [(1, "abbaab"), (2, "bbbbab"), (3, "aaaa")]
    d, e = frames(spark, docs, entities)
    index = I.build_segment_index(e, 2)
    real = X.pieces_of
    monkeypatch.setattr(X, "pieces_of", lambda t, h, limit=piece: real(t, h, limit))
    found = extract_with(d, index, 2)
    assert rows(found) == matches(docs, entities, 2)
    assert "hashpartitioning" not in found._jdf.queryExecution().executedPlan().toString()


def test_weights_come_from_the_join_where_the_trie_is_too_large(example, monkeypatch):
    docs, entities = example
    monkeypatch.setattr(W, "TRIE_BUDGET", 1)
    assert rows(extract(docs, entities, 1, "weighted")) == matches([(1, TEXT)], list(enumerate(NAMES, 1)), 1)


@pytest.mark.parametrize("known", [4, 1 << 18])
def test_competitors_shuffle_nothing_where_the_dictionary_travels(spark, monkeypatch, known):
    from dictspan.operators import spans as S

    rng = random.Random(11)
    docs = [(i % 5, "".join(rng.choice("abé") for _ in range(n))) for i, n in enumerate((70, 3, 150, 0, 16, 40))] + [(None, "abbaab"), (7, None)]
    entities = [(1, "abbaab"), (2, "bbéab"), (3, "aaaa"), (4, "éaéaéaé")]
    d, e = frames(spark, docs, entities)
    monkeypatch.setattr(S, "KNOWN", known)
    want = matches([x for x in docs if x[0] is not None], entities, 2)
    for name in ("brute force", "neighborhoods", "span join"):
        found = B.methods()[name](d, e, 2)
        assert rows(found.where("doc_id is not null")) == want, name
        assert "hashpartitioning" not in found._jdf.queryExecution().executedPlan().toString(), name
    monkeypatch.setattr(S, "ENTITIES", 0)
    d, e = frames(spark, [(i, t) for i, (_, t) in enumerate(docs)], entities[:3])
    for name in ("brute force", "neighborhoods", "span join"):
        found = B.methods()[name](d, e, 2)
        assert rows(found) == matches([(i, t) for i, (_, t) in enumerate(docs)], entities[:3], 2), name
        assert "MapInArrow" not in found._jdf.queryExecution().executedPlan().toString(), name


@pytest.mark.parametrize("at_once", [1, 7, 1 << 17])
def test_votes_by_grams_are_counted_in_the_task(spark, monkeypatch, at_once):
    from dictspan.operators import spans as S

    rng = random.Random(12)
    docs = [(i, "".join(rng.choice("abé") for _ in range(n))) for i, n in enumerate((70, 3, 150, 0, 16))] + [(9, "xabbaéabx"), (9, "abbaéaab"), (10, None)]
    entities = [(1, "abbaéab"), (2, "bbéab"), (3, "aa"), (4, "éaéaéaéab"), (5, "abbaéab")]
    d, e = frames(spark, docs, entities)
    monkeypatch.setattr(S, "CANDIDATES", at_once)
    for q in (2, 3) if at_once == 7 else (2,):
        found = B.gram_extract(d, e, 2, q)
        assert rows(found) == sorted(r for x in docs for r in matches([x], entities, 2))
        assert "hashpartitioning" not in found._jdf.queryExecution().executedPlan().toString()
    if at_once == 7:
        monkeypatch.setattr(S, "ENTITIES", 0)
        docs = docs[:5]
        assert rows(B.gram_extract(d.where("doc_id < 5"), e, 2, 2)) == matches(docs, entities, 2)


def test_weights_of_a_stream_are_counted_in_the_task(spark, example, tmp_path, monkeypatch):
    from dictspan.streaming.streams import evolving_weights

    docs, entities = example
    docs.union(docs).write.parquet(str(tmp_path / "docs"))
    want = sorted((r.gram, 2 * r.weight) for r in W.weights_shared(docs, entities, 2, "join").collect())
    met = []
    real = W.meet
    monkeypatch.setattr(W, "meet", lambda *a: met.append(1) or real(*a))
    for budget in (W.TRIE_BUDGET, 1):
        monkeypatch.setattr(W, "TRIE_BUDGET", budget)
        got = evolving_weights(spark.readStream.schema(docs.schema).parquet(str(tmp_path / "docs")), entities, 2)
        assert sorted(tuple(r) for r in got.select("gram", "weight").collect()) == want
        assert bool(met) == (budget == 1)  # rows of substrings are made only where the trie is too large


def test_shared_prefixes_are_counted_once_where_the_index_seems_too_large(spark, monkeypatch):
    from dictspan.operators import extract as X

    docs = [(i, f"order {i} by Customer#{i:06d} x") for i in range(3)]
    d, e = frames(spark, docs, [(i, f"Customer#{i:06d}") for i in range(500)])
    index = I.build_segment_index(e, 1)
    segs = index.select("seg").distinct()
    by_characters, by_nodes = (X.table_bytes(segs, "seg", shared=x) for x in (False, True))
    assert by_nodes >= X.collected(index, 1).automaton.nbytes > by_nodes // 2
    want = [r.asDict() for r in (work_counters(d, X.collected(index, 1), extension=x).first() for x in ("subtrie", "shared"))]
    monkeypatch.setattr(X, "INDEX_BYTES", by_nodes + 16 * 500 * 15 + 1000)
    assert X.INDEX_BYTES < by_characters + 16 * 500 * 15
    assert [work_counters(d, X.collected(index, 1), extension=x).first().asDict() for x in ("subtrie", "shared")] == want
    monkeypatch.setattr(X, "INDEX_BYTES", by_nodes)
    with pytest.raises(MemoryError):
        X.collected(index, 1)
