"""Every operator on nulls, empty and long texts, ties, repeated rows, empty tables and clashing column names."""

import pytest
from pyspark.sql import functions as F

from dictspan.llm.decontaminate import leaks
from dictspan.llm.embeddings import near_vectors
from dictspan.llm.langid import identify
from dictspan.llm.licenses import scan_licenses
from dictspan.llm.lm_score import score_texts
from dictspan.llm.mixing import mixed_documents
from dictspan.llm.pii import Finder, find_pii, generated, train
from dictspan.llm.simhash import near_duplicates
from dictspan.llm.substrings import repeated_words
from dictspan.llm.toxicity import fit, score

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long, id long, fp string, score double, label string, held boolean, blk int, pattern int, size long, kept string, language string, spans string, redacted string, rest long, c1 string"
LONG = "der the une " * 120_000
EXTRA = (9, "x", 0.5, "y", True, 3, 4, 5, "z", "l", "s", "r", 1, "c")
ROWS = [
    (1, "the quick brown fox jumps over the lazy dog", "en", "a", 43),
    (1, "the quick brown fox jumps over the lazy dog", "en", "a", 43),
    (2, "the quick brown fox jumps over the lazy dog", None, None, None),
    (3, None, "en", "b", None),
    (4, "", None, "a", 0),
    (5, " \t\n ", "de", "b", 4),
    (6, LONG, "de", "a", len(LONG)),
    (None, "der schnelle braune fuchs springt", "de", None, 1),
    (7, "été 🙂 \u0000 Licensed under the MIT License. bob@example.com 12345", "fr", "c", 5),
    (8, "...", "fr", "c", 3),
]


@pytest.fixture(scope="module")
def odd(spark):
    return spark.createDataFrame([r + EXTRA for r in ROWS], SCHEMA).repartition(3)


@pytest.fixture(scope="module")
def nothing(spark):
    return spark.createDataFrame([], SCHEMA)


def by_id(frame, column="id"):
    out = {}
    for r in frame.collect():
        out.setdefault(r[column], []).append(r)
    return out


def test_simhash(odd, nothing):
    got = by_id(near_duplicates(odd))
    assert sum(map(len, got.values())) == len(ROWS)
    assert {r.component for r in got[1] + got[2]} == {1}
    assert {r.fp for i in (3, 4, 5) for r in got[i]} == {0} and {got[i][0].component for i in (3, 4, 5)} == {3}
    assert near_duplicates(nothing).count() == 0


def test_language(odd, nothing):
    got = by_id(identify(odd, odd, keep=("id", "text", "language")))
    assert sum(map(len, got.values())) == len(ROWS)
    assert all(got[i][0].language == "und" and got[i][0].score == 0 for i in (3, 4, 5, 8))
    assert all(r.language in ("en", "de", "fr") and 0 <= r.score <= 1 for i in (1, 2, 6, 7, None) for r in got[i])
    assert {r.language for r in identify(odd, nothing).collect()} == {"und"}
    assert identify(nothing, nothing).count() == 0


def test_toxicity(odd, nothing):
    model = fit([b"you idiot moron"] * 5 + [b"a nice day out"] * 5, __import__("numpy").array([1] * 5 + [0] * 5))
    got = by_id(score(odd, model))
    assert sum(map(len, got.values())) == len(ROWS) and all(0 <= r.score <= 1 for x in got.values() for r in x)
    assert got[3][0].score == got[4][0].score and got[1][0].score == got[2][0].score
    assert {r.score for r in score(odd, None).collect()} == {0.5}
    assert score(nothing, model).count() == 0


def test_personal_data(odd, nothing):
    model = Finder(train(generated(40, 1), steps=3))
    got = by_id(find_pii(odd, model=model, redact=True, keep=("spans", "redacted", "id")))
    assert sum(map(len, got.values())) == len(ROWS)
    assert got[7][0].n_email == 1 and "<EMAIL>" in got[7][0].redacted and got[3][0].redacted is None and got[4][0].redacted == ""
    assert find_pii(nothing, model=model).count() == 0
    assert find_pii(nothing).count() == 0


def test_decontamination(spark, odd, nothing):
    bench = spark.createDataFrame([(1, "jumps over the lazy dog and runs away from the quick brown fox again"), (2, "short"), (3, None), (4, LONG[:300])], "item_id long, text string")
    found = {(r.id, r.item) for r in leaks(odd, bench).collect()}
    assert found == {(6, 4)}
    assert leaks(nothing, bench).count() == 0 and leaks(odd, bench.limit(0)).count() == 0


def test_substrings(odd, nothing):
    got = by_id(repeated_words(odd, text=True))
    assert sum(map(len, got.values())) == len(ROWS)
    assert got[3][0].n_words == 0 and got[6][0].n_words == 360_000 and got[6][0].n_removed == 0
    assert got[2][0].n_removed == 0 and got[2][0].kept.startswith("the quick")  # nine words hold no window
    assert repeated_words(nothing).count() == 0


def test_language_model(odd, nothing):
    got = by_id(score_texts(odd, F.col("doc_id") == 2))
    assert sum(map(len, got.values())) == len(ROWS)
    assert got[3][0].n_tokens == 1 and got[6][0].n_tokens == 360_001 and got[2][0].held_out and not got[None][0].held_out
    assert all(r.score <= 0 and r.base_score <= 0 for x in got.values() for r in x)
    assert score_texts(nothing, F.col("doc_id") == 2).count() == 0
    assert {r.base_score for r in score_texts(odd, F.lit(True)).collect()} == {0.0}


def test_mixing(odd, nothing):
    got = by_id(mixed_documents(odd), "doc_id")
    assert sum(map(len, got.values())) == len(ROWS)
    assert all(r.taken <= 2 * r.size and r.taken >= 0 for x in got.values() for r in x)
    assert got[3][0].size == 0 and got[3][0].taken == 0
    assert mixed_documents(nothing).count() == 0


def test_licenses(odd, nothing):
    got = by_id(scan_licenses(odd))
    assert sum(map(len, got.values())) == len(ROWS)
    assert got[7][0].license == "mit" and got[3][0].license == got[4][0].license == "none"
    assert scan_licenses(nothing).count() == 0


def test_embeddings(spark):
    schema = "vec_id long, embedding array<float>, id long, vec string, root int"
    v = [1.0, 2.0, 3.0]
    rows = [(1, v), (1, v), (2, v), (3, None), (4, []), (5, [0.0, 0.0, 0.0]), (6, [1.0, None, 2.0]), (7, [float("inf"), 1.0, 1.0]), (None, v), (8, [1.0, 2.0]), (9, [1.0, 2.0, 3.1])]
    got = by_id(near_vectors(spark.createDataFrame([(*r, 1, "x", 2) for r in rows], schema)))
    assert sum(map(len, got.values())) == len(rows)
    assert [r.n_links for r in got[1]] == [3, 3] and got[9][0].n_links == 3 and got[9][0].component == 1
    assert all(got[i][0].n_links == 0 and got[i][0].component == i and got[i][0].kept for i in (3, 4, 5, 6, 7, 8)) and got[None][0].n_links == 0
    assert near_vectors(spark.createDataFrame([], schema)).count() == 0


def test_pipeline_stages(spark, odd, nothing, tmp_path):
    import corpus_pipeline as C

    spark.createDataFrame([(1, "jumps over the lazy dog and runs away from the quick brown fox again")], "item_id long, text string").write.parquet(str(tmp_path / "benchmark.parquet"))
    for start in (nothing, odd):
        docs, columns, kept = start, sorted(start.columns), [[(r.doc_id, r.text) for r in start.collect()]]
        for k, (_, stage) in enumerate(C.STAGES):
            path = str(tmp_path / f"{k}-{start is odd}")
            stage(spark, docs, str(tmp_path)).write.parquet(path)
            docs = spark.read.parquet(path)
            if k < len(C.STAGES) - 1:
                assert sorted(docs.columns) == columns
                kept.append([(r.doc_id, r.text) for r in docs.collect()])
        assert docs.count() == len(kept[-1])
    rows, lettered, single, clean, redacted = kept
    # no letters, no language; every row that stays is one of the rows
    assert all(t and any(c.isalpha() for c in t) for _, t in lettered) and set(lettered) <= set(rows)
    # one of each group of copies, the smallest id; different texts of one id, or of none, all stay
    least = {}
    for d, t in lettered:
        least[t] = d if t not in least or (d is not None and (least[t] is None or d < least[t])) else least[t]
    assert sorted(single, key=str) == sorted(((d, t) for t, d in least.items()), key=str)
    assert sorted(clean, key=str) == sorted(single, key=str)
    assert sorted(map(str, (d for d, _ in redacted))) == sorted(map(str, (d for d, _ in clean)))
    assert not any("bob@example.com" in t for _, t in redacted)


def test_pii_states_are_those_of_the_training():
    import numpy as np

    from dictspan.llm import pii

    rng = np.random.default_rng(4)
    p = pii.initial(pii.HIDDEN, 4)
    codes = rng.integers(0, pii.CLASSES, (40, 30)).astype(np.intp)
    for d in "fb":
        assert np.allclose(pii._states(p, d, codes, None), pii._direction(p, d, codes, []), atol=1e-5)
        live = np.arange(40)[:, None] < rng.integers(1, 41, 30)
        masked = pii._states(p, d, codes, live.astype(np.float32))
        for i in (0, 7, 29):
            n = int(live[:, i].sum())
            assert np.allclose(masked[:n, :, i], pii._direction(p, d, codes[:n, i : i + 1], [])[:, :, 0], atol=1e-5) and not masked[n:, :, i].any()
