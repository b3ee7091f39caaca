"""Partition schemes: every entity is cut into tau+1 non-empty pieces."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from dictspan.functions.kernels import best_split
from dictspan.functions.text import upto
from dictspan.sources.tables import spread

METHODS = ("plain", "length", "bounds", "bounds+last", "pruned")


def _pieces(frame: DataFrame) -> DataFrame:
    """Adds the piece and what lies around it to rows (entity_id, entity, seg_no, seg_start, seg_len)."""
    e, start, n = F.col("entity"), F.col("seg_start"), F.col("seg_len")
    left = F.substring(e, F.lit(1), start - 1)
    return frame.select(
        "entity_id", F.col("seg_no").cast("int").alias("seg_no"), start.cast("int").alias("seg_start"),
        F.substring(e, start, n).alias("seg"), F.when(start > 1, left).otherwise(F.lit("")).alias("left_part"),
        F.substring(e, start + n, F.length(e)).alias("right_part"),
        F.when(start > 1, F.reverse(left)).otherwise(F.lit("")).alias("left_rev"), F.length(e).cast("int").alias("ent_len"),
    )


def even_plan(entities: DataFrame, tau: int) -> DataFrame:
    """Cut positions of the even split: the first (length mod tau+1) pieces are one longer."""
    n = F.length("entity")
    base, more = F.floor(n / (tau + 1)).cast("int"), (n % (tau + 1)).cast("int")
    piece = F.transform(F.sequence(F.lit(0), F.lit(tau)), lambda i: F.struct((i + 1).alias("seg_no"), (i * base + F.least(i, more) + 1).alias("seg_start"), (base + (i < more).cast("int")).alias("seg_len")))
    return entities.where(n > tau).select("entity_id", "entity", F.inline(piece))


def split_even(entities: DataFrame, tau: int) -> DataFrame:
    return _pieces(even_plan(entities, tau))


def apply_split(entities: DataFrame, plan: DataFrame) -> DataFrame:
    """Segments from given cut positions."""
    return _pieces(entities.join(plan.select("entity_id", "seg_no", "seg_start", "seg_len"), "entity_id"))


def substring_weights(entities: DataFrame, weights: DataFrame, tau: int, longest: int | None = None) -> DataFrame:
    """(entity_id, entity, w): for each entity the non-zero weights of its substrings that can be pieces.

    Substrings are exploded, joined with the weights by content and gathered
    again by entity; a substring without a weight occurs nowhere.
    """
    n = F.length("entity")
    cap = n - tau if longest is None else F.least(n - tau, F.lit(longest))
    at = F.transform(upto(1, n), lambda i: F.transform(upto(1, F.least(cap, n - i + 1)), lambda k: F.struct(i.alias("a"), k.alias("k"), F.substring(F.col("entity"), i, k).alias("gram"))))
    subs = entities.where(n > tau).select("entity_id", F.inline(F.flatten(at)))
    found = subs.join(weights, "gram").groupBy("entity_id").agg(F.collect_list(F.struct("a", "k", "weight")).alias("w"))
    return entities.where(n > tau).join(found, "entity_id", "left").select("entity_id", "entity", "w")


def split_dp(entities: DataFrame, weights: DataFrame, tau: int, method: str = "pruned", longest: int | None = None, beta: float | None = None) -> DataFrame:
    """Best split by dynamic programming.

    Plan rows (entity_id, seg_no, seg_start, seg_len, seg_weight, plan_weight,
    steps); ``steps`` counts the inner steps of the entity's table (M6).  With
    ``longest`` pieces above that length are not considered.  With ``beta``, the
    exponent of a fitted weight law, pieces shorter than the law finds worth
    considering (P9) are left out, which can miss the best plan where weights do
    not follow the law.
    """
    if method not in METHODS:
        raise ValueError(f"unknown method {method}")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            out = {k: [] for k in ("entity_id", "seg_no", "seg_start", "seg_len", "seg_weight", "plan_weight", "steps")}
            for e, n, w in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), b.column(2).to_pylist()):
                table = np.zeros((n + 1, n + 1))
                for r in w or ():
                    table[r["a"] - 1, r["a"] - 1 + r["k"]] = r["weight"]
                rows = table.tolist()
                far, near = longest or n, 1 if beta is None else max(1, min(n // (tau + 1), int(min_useful_length(n, tau, beta))))
                free = longest is None and beta is None
                cost = (lambda a, z: rows[a][z]) if free else (lambda a, z: rows[a][z] if near <= z - a <= far else float("inf"))
                total, ends, steps = best_split(cost, n, tau, method if free else "length")
                for i, (a, z) in enumerate(zip([0, *ends], ends)):
                    for k, v in zip(out, (e, i + 1, a + 1, z - a, int(rows[a][z]), int(total), steps)):
                        out[k].append(v)
            yield pa.RecordBatch.from_arrays([pa.array(v, t) for v, t in zip(out.values(), (pa.int64(), *[pa.int32()] * 3, *[pa.int64()] * 3))], list(out))

    ready = spread(substring_weights(entities, weights, tau, longest).select("entity_id", F.length("entity").alias("n"), "w"))
    return ready.mapInArrow(run, "entity_id long, seg_no int, seg_start int, seg_len int, seg_weight long, plan_weight long, steps long")


def split_enumerate(entities: DataFrame, weights: DataFrame, tau: int, max_len: int = 24) -> DataFrame:
    """Best split by trying all cuts, relationally: tau joins that append a piece.

    For entities of at most ``max_len`` characters; C(length-1, tau) rows each.
    """
    n = F.length("entity")
    brief = entities.where((n > tau) & (n <= max_len))
    ends = brief.select("entity_id", "entity", F.explode(upto(1, n)).alias("z"))
    plans = brief.select("entity_id", "entity", F.lit(0).alias("z"), F.lit(0).cast("long").alias("plan_weight"), F.array().cast("array<int>").alias("cuts"))
    for i in range(tau + 1):
        nxt = ends.select(F.col("entity_id").alias("e2"), F.col("z").alias("z2"))
        grown = plans.join(nxt, (F.col("entity_id") == F.col("e2")) & (F.col("z2") > F.col("z")) & (F.col("z2") <= F.length("entity") - (tau - i)))
        if i == tau:
            grown = grown.where("z2 = length(entity)")
        piece = grown.withColumn("gram", F.substring(F.col("entity"), F.col("z") + 1, F.col("z2") - F.col("z")))
        weighed = piece.join(weights, "gram", "left")
        plans = weighed.select("entity_id", "entity", F.col("z2").alias("z"), (F.col("plan_weight") + F.coalesce("weight", F.lit(0))).alias("plan_weight"), F.concat("cuts", F.array("z2")).alias("cuts"))
    return plans.groupBy("entity_id").agg(F.min(F.struct("plan_weight", "cuts")).alias("p")).select("entity_id", "p.plan_weight", "p.cuts")


def fit_weight_law(weights: DataFrame) -> DataFrame:
    """(alpha, beta) of weight = alpha * length^beta, by regression of the mean weight of each length."""
    by = weights.groupBy(F.length("gram").alias("n")).agg(F.avg("weight").alias("w")).where("w > 0")
    x, y = F.log(F.col("n").cast("double")), F.log("w")
    return by.agg(F.exp(F.regr_intercept(y, x)).alias("alpha"), F.regr_slope(y, x).alias("beta"), F.count("*").alias("lengths"))


def min_useful_length(length: int, tau: int, beta: float) -> float:
    """Shortest piece worth considering under the weight law."""
    return length * (tau + 1) ** (1.0 / beta - 1.0)


def check_split(segments: DataFrame, entities: DataFrame, tau: int) -> DataFrame:
    """Entities whose pieces are not tau+1 non-empty strings that make up the entity (P11); empty if all do."""
    joined = segments.groupBy("entity_id").agg(F.count("*").alias("n"), F.min(F.length("seg")).alias("least"), F.array_join(F.transform(F.array_sort(F.collect_list(F.struct("seg_no", "seg"))), lambda r: r["seg"]), "").alias("whole"))
    both = entities.join(joined, "entity_id", "left")
    bad = F.col("n").isNull() | (F.col("n") != tau + 1) | (F.col("least") < 1) | (F.col("whole") != F.col("entity"))
    return both.where(bad).select("entity_id", "n", "least", "whole")
