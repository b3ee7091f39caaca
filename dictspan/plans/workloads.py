"""Experiment workloads on the given tables (K1 to K12); each returns its results as a DataFrame."""

from __future__ import annotations

import time

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from dictspan.operators import baselines as B
from dictspan.operators import metrics as M
from dictspan.operators import partition as P
from dictspan.operators import weights as W
from dictspan.operators.extract import collected, extract_with, work_counters
from dictspan.operators.segindex import build_segment_index, trie_nodes
from dictspan.plans.extractor import extract
from dictspan.sources.fixtures import FIXTURES, vocabulary


#: Fixtures and thresholds of the experiments: names, links, damaged titles, customers with one prefix, event types.
GRID = {"e": (1, 2), "s": (1, 2, 3, 4), "u": (1, 2, 3, 4, 5), "lp": (2, 4, 6, 8, 10), "c": (1,)}
REPEATS = 3


def _timed(frame: DataFrame, repeats: int = REPEATS) -> float:
    """Median seconds of draining a plan."""
    return round(M.time_run(lambda: frame, repeats), 3)


def _load(spark: SparkSession, sf_dir: str, key: str) -> tuple[DataFrame, DataFrame]:
    """Documents and entities of a fixture, made once and kept while a workload runs."""
    return FIXTURES[key].documents(spark, sf_dir).persist(), FIXTURES[key].entities(spark, sf_dir).persist()


def _free(*frames: DataFrame) -> None:
    for f in frames:
        f.unpersist()


def weights_of(docs: DataFrame, entities: DataFrame, tau: int) -> DataFrame:
    """Dictionary weights by suffix pointers, or by the join where the trie is too large to travel."""
    try:
        return W.weights_shared(docs, entities, tau)
    except MemoryError:
        return W.weights_shared(docs, entities, tau, "join")


def extension_workload(spark: SparkSession, sf_dir: str, grid: dict[str, tuple[int, ...]] | None = None) -> DataFrame:
    """Plain, subtrie and shared extension with even splits: median seconds of search and extension, candidates, band arrays, dropped, and speed-up over plain (K2, K3, M5, M9)."""
    rows = []
    for key, taus in (grid or GRID).items():
        docs, entities = _load(spark, sf_dir, key)
        for tau in taus:
            index = build_segment_index(entities, tau)
            small = collected(index, tau)
            for method in ("plain", "subtrie", "shared"):
                times = []
                for _ in range(REPEATS):
                    began = time.perf_counter()
                    work = work_counters(docs, small, extension=method).first()
                    times.append(time.perf_counter() - began)
                rows.append((key, tau, method, round(sorted(times)[len(times) // 2], 3), work["hits"] or 0, work["candidates"] or 0, work["arrays"] or 0, work["dropped"] or 0))
        _free(docs, entities)
    faster, fewer = M.ratios(rows, (0, 1), 3, 2, "plain"), M.ratios(rows, (0, 1), 6, 2, "plain")
    return spark.createDataFrame([(*r, a, b) for r, a, b in zip(rows, faster, fewer)], "fixture string, tau int, method string, seconds double, hits long, candidates long, arrays long, dropped long, speedup double, arrays_ratio double")


def split_workload(spark: SparkSession, sf_dir: str, grid: dict[str, tuple[int, ...]] | None = None) -> DataFrame:
    """The five ways to find the best split, and the one bounded by the weight law: median seconds, inner steps, total weight, speed-up over the plain table."""
    rows = []
    for key, taus in (grid or {"s": (1, 2, 3, 4), "u": (1, 2, 3, 4)}).items():
        docs, entities = _load(spark, sf_dir, key)
        for tau in taus:
            weights = weights_of(docs, entities, tau).persist()
            beta = P.fit_weight_law(weights).first()["beta"]
            for method in (*P.METHODS, *(["law"] if beta else [])):
                plan = P.split_dp(entities, weights, tau, "length", beta=beta) if method == "law" else P.split_dp(entities, weights, tau, method)
                r = plan.agg(F.sum("seg_weight").alias("w"), F.sum(F.when(F.col("seg_no") == 1, F.col("steps"))).alias("steps")).first()
                rows.append((key, tau, method, _timed(plan), int(r["steps"] or 0), int(r["w"] or 0)))
            _free(weights)
        _free(docs, entities)
    faster = M.ratios(rows, (0, 1), 4, 2, P.METHODS[0])
    return spark.createDataFrame([(*r, a) for r, a in zip(rows, faster)], "fixture string, tau int, method string, seconds double, steps long, total_weight long, fewer_steps double")


def policy_workload(spark: SparkSession, sf_dir: str, grid: dict[str, tuple[int, ...]] | None = None) -> DataFrame:
    """Even against weighted split: candidates, seconds by stage, total, and how many times better than even (K5, K6, M9)."""
    rows = []
    for key, taus in (grid or {"e": (1, 2), "s": (1, 2, 3, 4), "u": (1, 2, 3, 4)}).items():
        docs, entities = _load(spark, sf_dir, key)
        for tau in taus:
            weights = weights_of(docs, entities, tau)
            weigh = _timed(weights)
            weights = weights.persist()
            plan = P.split_dp(entities, weights, tau)
            split = _timed(plan)
            plan = plan.persist()
            for policy, index in (("even", build_segment_index(entities, tau)), ("weighted", build_segment_index(entities, tau, plan))):
                n = M.candidates_from_weights(index, weights).first()["candidates"]
                online = (weigh, split) if policy == "weighted" else (0.0, 0.0)
                seconds = _timed(extract_with(docs, index, tau))
                rows.append((key, tau, policy, int(n or 0), *online, seconds, round(sum(online) + seconds, 3)))
            _free(weights, plan)
        _free(docs, entities)
    fewer, faster = M.ratios(rows, (0, 1), 3, 2, "even"), M.ratios(rows, (0, 1), 6, 2, "even")
    return spark.createDataFrame([(*r, a, b) for r, a, b in zip(rows, fewer, faster)], "fixture string, tau int, policy string, candidates long, weight_seconds double, split_seconds double, extract_seconds double, total_seconds double, fewer_candidates double, faster_extraction double")


#: Gram lengths and prefix lengths that the competitors are tuned over.
GRAM_LENGTHS, PREFIX_LENGTHS = (2, 3), (4, 8)


def competitor_workload(spark: SparkSession, sf_dir: str, grid: dict[str, tuple[int, ...]] | None = None) -> DataFrame:
    """Both policies against grams and neighbourhoods at their best parameters, which `tune` finds (K7, B10): seconds, matches, and how many times slower than the weighted split.

    Neighbourhoods need entities longer than half the threshold, which all fixtures have.
    """
    rows = []
    for key, taus in (grid or {"s": (1, 2), "u": (1, 2)}).items():
        docs, entities = _load(spark, sf_dir, key)
        for tau in taus:
            for policy in ("weighted", "even"):
                began = time.perf_counter()
                n = extract(docs, entities, tau, policy).count()
                rows.append((key, tau, policy, None, round(time.perf_counter() - began, 3), n))
            for name, method, values in (("grams", B.gram_extract, GRAM_LENGTHS), ("neighbourhoods", B.neighborhood_extract, PREFIX_LENGTHS)):
                best, seconds = B.tune(method, docs, entities, tau, list(values))[0]
                rows.append((key, tau, name, best, round(seconds, 3), method(docs, entities, tau, best).count()))
        _free(docs, entities)
    slower = M.ratios([(*r[:4], 1 / max(r[4], 1e-9)) for r in rows], (0, 1), 4, 2, "weighted")
    return spark.createDataFrame([(*r, a) for r, a in zip(rows, slower)], "fixture string, tau int, method string, parameter int, seconds double, matches long, times_weighted double")


def all_methods_workload(spark: SparkSession, sf_dir: str, key: str = "e", tau: int = 1) -> DataFrame:
    """All complete methods on one fixture: seconds and matches, which must agree (K3)."""
    docs, entities = _load(spark, sf_dir, key)
    rows = []
    for name, method in B.methods().items():
        began = time.perf_counter()
        n = method(docs, entities, tau).count()
        rows.append((key, tau, name, round(time.perf_counter() - began, 3), n))
    _free(docs, entities)
    return spark.createDataFrame(rows, "fixture string, tau int, method string, seconds double, matches long")


def index_size_workload(spark: SparkSession, sf_dir: str, keys: tuple[str, ...] = ("s", "u", "lp"), taus: tuple[int, ...] = (1, 2, 4)) -> DataFrame:
    """Rows, characters and bytes of every index by tau, gram length and prefix length, and of the arrays that travel (K8, M8)."""
    out, arrays = None, []

    def add(key: str, name: str, tau: int, frame: DataFrame, columns: list[str]) -> None:
        nonlocal out
        row = M.index_size(frame, columns).select(F.lit(key).alias("fixture"), F.lit(name).alias("index"), F.lit(tau).alias("tau"), "*")
        out = row if out is None else out.union(row)

    for key in keys:
        entities = FIXTURES[key].entities(spark, sf_dir)
        for tau in taus:
            index = build_segment_index(entities, tau)
            add(key, "segments", tau, index, ["seg"])
            add(key, "segment trie nodes", tau, trie_nodes(index).select(F.lit("x").alias("c")), ["c"])
            add(key, "sorted remainders", tau, index, ["left_rev", "right_part"])
            for prefix in PREFIX_LENGTHS:
                add(key, f"neighborhoods, prefix {prefix}", tau, B.neighborhood_index(entities, tau, prefix), ["variant"])
            small = collected(index, tau)
            arrays.append((key, "segment automaton, arrays", tau, len(small.segs), 0, small.automaton.nbytes))
        for q in (2, 4, 7):
            add(key, f"grams, q={q}", 0, B.gram_index(entities, q), ["gram"])
        add(key, "dictionary substrings", max(taus), W.dictionary_grams(entities, 12), ["gram"])
    return out.union(spark.createDataFrame(arrays, out.schema))


def dictionary_scale_workload(spark: SparkSession, sf_dir: str, tau: int = 1, parts: int = 6) -> DataFrame:
    """Weighted split as the dictionary grows by sixths of the vocabulary: candidates of both policies, seconds with weights and split, matches, and growth over the first sixth (K9, M9).

    The sixths are the experiment's parameter: shares of the whole vocabulary by a hash.
    """
    docs = FIXTURES["e"].documents(spark, sf_dir).unionByName(FIXTURES["s"].documents(spark, sf_dir)).persist()
    words = vocabulary(spark, sf_dir).where(F.length("entity") > tau).persist()
    rows = []
    for k in range(1, parts + 1):
        some = words.where(F.pmod(F.xxhash64("entity"), F.lit(parts)) < k)
        began = time.perf_counter()
        weights = W.weights_shared(docs, some, tau).persist()
        plan = P.split_dp(some, weights, tau).persist()
        n = extract_with(docs, build_segment_index(some, tau, plan), tau).count()
        seconds = round(time.perf_counter() - began, 3)
        even, best = (M.candidates_from_weights(build_segment_index(some, tau, p), weights).first()["candidates"] for p in (None, plan))
        rows.append((k, some.count(), int(even or 0), int(best or 0), seconds, n))
        _free(weights, plan)
    _free(docs, words)
    return spark.createDataFrame([(*r, round(r[1] / max(1, rows[0][1]), 3), round(r[4] / rows[0][4], 3)) for r in rows], "sixths int, n_entities long, candidates_even long, candidates_weighted long, seconds double, matches long, entities_growth double, seconds_growth double")


def document_scale_workload(spark: SparkSession, sf_dir: str, key: str = "lp", tau: int = 4, parts: int = 4) -> DataFrame:
    """Even extraction as the documents grow by quarters: characters, median seconds, matches and growth over the first quarter.

    The quarters are the experiment's parameter: shares of all documents by a hash.
    """
    docs, entities = _load(spark, sf_dir, key)
    rows = []
    for k in range(1, parts + 1):
        some = docs.where(F.pmod(F.xxhash64("doc_id"), F.lit(parts)) < k)
        found = extract_with(some, build_segment_index(entities, tau), tau)
        rows.append((k, some.agg(F.sum(F.length("text"))).first()[0] or 0, _timed(found), found.count()))
    _free(docs, entities)
    return spark.createDataFrame([(*r, round(r[1] / max(1, rows[0][1]), 3), round(r[2] / rows[0][2], 3)) for r in rows], "quarters int, characters long, seconds double, matches long, characters_growth double, seconds_growth double")


def weight_steps_workload(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Steps through the dictionary trie with restarts and with suffix pointers."""
    out = None
    for key, tau in (("e", 1), ("s", 2), ("u", 2), ("c", 1)):
        docs, entities = FIXTURES[key].documents(spark, sf_dir), FIXTURES[key].entities(spark, sf_dir)
        row = W.counting_steps(docs, entities, tau).select(F.lit(key).alias("fixture"), F.lit(tau).alias("tau"), "*")
        out = row if out is None else out.union(row)
    return out


def skew_workload(spark: SparkSession, sf_dir: str, tau: int = 1) -> DataFrame:
    """Segments of the customers' names with their postings: the shared prefix holds every entity."""
    _, entities = _load(spark, sf_dir, "c")
    return build_segment_index(entities, tau).groupBy("seg").agg(F.count("*").alias("n_postings"))


def workload_queries() -> dict:
    """name -> (query, SQL or None)."""
    return {
        "workload_extension": (extension_workload, None),
        "workload_split_time": (split_workload, None),
        "workload_policies": (policy_workload, None),
        "workload_competitors": (competitor_workload, None),
        "workload_all_methods": (all_methods_workload, None),
        "workload_document_scale": (document_scale_workload, None),
        "workload_weight_steps": (weight_steps_workload, None),
        "workload_index_sizes": (index_size_workload, None),
        "workload_dictionary_scale": (dictionary_scale_workload, None),
        "workload_skew": (skew_workload, "SELECT seg, count(*) AS n_postings FROM (SELECT left(c_name, (length(c_name) + 1) // 2) AS seg FROM customer UNION ALL SELECT substring(c_name, (length(c_name) + 1) // 2 + 1) FROM customer) GROUP BY seg"),
    }
