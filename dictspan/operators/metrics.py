"""Cost and accuracy measures."""

from __future__ import annotations

import math
import time
from collections.abc import Callable

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from dictspan.operators.segindex import trie_nodes
from dictspan.sources.tables import drain


def candidates_from_weights(index: DataFrame, weights: DataFrame) -> DataFrame:
    """Sum over segments of occurrences times postings (M1), without extracting."""
    lists = index.groupBy("seg").agg(F.count("*").alias("n"))
    met = lists.join(weights, lists["seg"] == weights["gram"])
    return met.agg(F.coalesce(F.sum(F.col("n") * F.col("weight")), F.lit(0)).cast("long").alias("candidates"))


def segment_costs(index: DataFrame, weights: DataFrame) -> DataFrame:
    """Postings, occurrences and their product for each segment (M3)."""
    lists = index.groupBy("seg").agg(F.count("*").alias("n_postings"))
    met = lists.join(weights.withColumnRenamed("gram", "seg"), "seg", "left")
    w = F.coalesce("weight", F.lit(0)).cast("long")
    return met.select("seg", "n_postings", w.alias("weight"), (F.col("n_postings") * w).alias("cost"))


def plan_weights(plan: DataFrame) -> DataFrame:
    """Weight of each entity's plan (M2)."""
    return plan.groupBy("entity_id").agg(F.sum("seg_weight").cast("long").alias("plan_weight"))


def sharing_ratio(index: DataFrame, entities: DataFrame) -> DataFrame:
    """Entity characters over trie nodes (M4)."""
    nodes = trie_nodes(index).agg(F.count("*").alias("nodes"))
    chars = entities.agg(F.sum(F.length("entity")).alias("characters"))
    return chars.join(nodes, F.lit(True)).select(F.col("characters").cast("long").alias("characters"), "nodes", F.round(F.col("characters") / F.col("nodes"), 6).alias("ratio"))


def time_run(build: Callable[[], DataFrame], repeats: int = 3) -> float:
    """Median seconds of building and draining a plan (M7)."""
    times = []
    for _ in range(repeats):
        began = time.perf_counter()
        drain(build())
        times.append(time.perf_counter() - began)
    return sorted(times)[len(times) // 2]


def ratios(rows: list[tuple], key: int | tuple[int, ...], value: int, label: int, base: str) -> list[float | None]:
    """How many times the value of the row labelled ``base`` each row's value is contained in, among rows of equal key (M9)."""
    key = (key,) if isinstance(key, int) else key
    first = {tuple(r[k] for k in key): r[value] for r in rows if r[label] == base}
    return [round(first[at] / r[value], 3) if (at := tuple(r[k] for k in key)) in first and r[value] else None for r in rows]


def index_size(index: DataFrame, columns: list[str]) -> DataFrame:
    """Rows, characters and bytes that an index stores in ``columns`` (M8); a row also holds an entity number of 8 bytes."""
    size = sum((F.coalesce(F.sum(F.octet_length(c)), F.lit(0)) for c in columns), F.lit(0)) + 8 * F.count("*")
    return _stored(index, columns, size.cast("long").alias("n_bytes"))


def stored_characters(index: DataFrame, columns: list[str]) -> DataFrame:
    """Rows and characters that an index stores in ``columns``."""
    return _stored(index, columns)


def _stored(index: DataFrame, columns: list[str], *more) -> DataFrame:
    chars = sum((F.coalesce(F.sum(F.length(c)), F.lit(0)) for c in columns[1:]), F.coalesce(F.sum(F.length(columns[0])), F.lit(0)))
    return index.agg(F.count("*").alias("n_rows"), chars.cast("long").alias("n_chars"), *more)


def recall_precision(found: DataFrame, truth: DataFrame) -> DataFrame:
    """Found, true and common matches and their ratios."""
    keys = ["doc_id", "entity_id", "start", "length"]
    both = found.select(*keys, F.lit(1).alias("f")).join(truth.select(*keys, F.lit(1).alias("t")), keys, "full_outer")
    sums = both.agg(F.count("f").alias("n_found"), F.count("t").alias("n_true"), F.count_if(F.col("f").isNotNull() & F.col("t").isNotNull()).alias("n_common"))
    rate = lambda n: F.round(F.when(F.col(n) > 0, F.col("n_common") / F.col(n)).otherwise(1.0), 6)
    return sums.select("n_found", "n_true", "n_common", rate("n_true").alias("recall"), rate("n_found").alias("precision"))


def strategy_count(length: int, tau: int) -> int:
    """Ways to cut an entity into tau+1 pieces."""
    return math.comb(length - 1, tau)


def strategy_counts(entities: DataFrame, tau: int) -> DataFrame:
    """C(length-1, tau) for each entity, as a product of quotients."""
    n = F.length("entity")
    ways = F.lit(1.0)
    for i in range(1, tau + 1):
        ways = ways * (n - i) / i
    return entities.where(n > tau).select("entity_id", n.cast("int").alias("length"), F.round(ways, 0).cast("long").alias("n_splits"))


def text_statistics(frame: DataFrame, column: str) -> DataFrame:
    """Count, mean, largest and least length."""
    n = F.length(column)
    return frame.agg(F.count(column).alias("n"), F.round(F.avg(n), 6).alias("avg_len"), F.max(n).cast("int").alias("max_len"), F.min(n).cast("int").alias("min_len"))


def space_model(entities: DataFrame, index: DataFrame, tau: int) -> DataFrame:
    """Postings and their doubling for sorted lists, against the trie's nodes."""
    n = entities.where(F.length("entity") > tau).agg(F.count("*").alias("n_entities"), F.sum(F.length("entity")).cast("long").alias("characters"))
    nodes = trie_nodes(index).agg(F.count("*").alias("nodes"))
    return n.join(nodes, F.lit(True)).select("n_entities", (F.col("n_entities") * (tau + 1)).alias("postings"), (F.col("n_entities") * 2 * (tau + 1)).alias("sorted_entries"), "characters", "nodes")


def span_counts(docs: DataFrame, entities: DataFrame, tau: int) -> DataFrame:
    """All and valid spans of each document, by arithmetic."""
    r = entities.agg(F.min(F.length("entity")).alias("a"), F.max(F.length("entity")).alias("b")).first()
    n = F.length("text").cast("long")
    lo, hi = F.lit(max(1, r["a"] - tau)), F.least(F.lit(r["b"] + tau).cast("long"), n)
    k = F.greatest(F.lit(0).cast("long"), hi - lo + 1)
    valid = k * (n + 1) - (lo + hi) * k / 2
    return docs.where("text is not null").select("doc_id", (n * (n + 1) / 2).cast("long").alias("all_spans"), F.round(valid, 0).cast("long").alias("valid_spans"))
