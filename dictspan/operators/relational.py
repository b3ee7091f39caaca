"""Relational operators around matches.

Each function takes matches (doc_id, entity_id, start, length, span, dist) and
what else it needs, and returns a DataFrame.
"""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def with_confidence(matches: DataFrame) -> DataFrame:
    """Adds confidence: one less the distance by the span's length."""
    return matches.withColumn("confidence", F.round(1 - F.col("dist") / F.col("length"), 6))


def with_context(matches: DataFrame, docs: DataFrame, k: int) -> DataFrame:
    """Adds the span with ``k`` characters on both sides."""
    first = F.greatest(F.lit(1), F.col("start") - k)
    return matches.join(docs, "doc_id").select(*matches.columns, F.substring("text", first, F.col("start") + F.col("length") + k - first).alias("context"))


def overlapping_pairs(matches: DataFrame) -> DataFrame:
    """Pairs of matches of different entities that share characters of a document (theta join by document)."""
    a = matches.select("doc_id", F.col("entity_id").alias("a_entity"), F.col("start").alias("a_start"), (F.col("start") + F.col("length") - 1).alias("a_end"))
    b = matches.select("doc_id", F.col("entity_id").alias("b_entity"), F.col("start").alias("b_start"), (F.col("start") + F.col("length") - 1).alias("b_end"))
    return a.join(b, "doc_id").where("a_entity < b_entity and a_start <= b_end and b_start <= a_end")


def co_mentions(matches: DataFrame, k: int) -> DataFrame:
    """Entity pairs that begin within ``k`` characters of each other, and in how many documents."""
    m = matches.select("doc_id", "entity_id", "start").distinct()
    a, b = m.toDF("doc_id", "a_entity", "a_start"), m.toDF("doc_id", "b_entity", "b_start")
    near = a.join(b, "doc_id").where((F.col("a_entity") < F.col("b_entity")) & (F.abs(F.col("a_start") - F.col("b_start")) <= k))
    return near.groupBy("a_entity", "b_entity").agg(F.countDistinct("doc_id").alias("n_docs"))


def in_intervals(matches: DataFrame, size: int) -> DataFrame:
    """Matches with the interval of ``size`` characters that holds them whole; interval join by bucket."""
    bucket = F.floor((F.col("start") - 1) / size).cast("int")
    whole = bucket == F.floor((F.col("start") + F.col("length") - 2) / size).cast("int")
    return matches.where(whole).select("doc_id", "entity_id", "start", "length", bucket.alias("bucket"))


def last_event_before(mentions: DataFrame, events: DataFrame) -> DataFrame:
    """As-of join: each mention (user_id, ts, event_id) with the user's last event of another kind before it.

    One window over the union of both sides, partitioned by user; no range join.
    """
    left = mentions.select("user_id", "ts", "event_id", F.lit(1).alias("side"), F.lit(None).cast("long").alias("other"))
    right = events.select("user_id", "ts", F.col("event_id"), F.lit(0).alias("side"), F.col("event_id").alias("other"))
    w = Window.partitionBy("user_id").orderBy("ts", "side", "event_id").rowsBetween(Window.unboundedPreceding, -1)
    return left.union(right).withColumn("before_id", F.last("other", ignorenulls=True).over(w)).where("side = 1").select("event_id", "user_id", "before_id")


def best_per_document(matches: DataFrame, k: int = 1) -> DataFrame:
    """The ``k`` closest matches of each document: least distance, then first start, then entity and length."""
    w = Window.partitionBy("doc_id").orderBy("dist", "start", "entity_id", "length")
    return matches.withColumn("place", F.row_number().over(w)).where(F.col("place") <= k)


def local_best(matches: DataFrame) -> DataFrame:
    """Matches that no overlapping match of the same document and entity beats (distance, then length, then start)."""
    b = matches.select(F.col("doc_id").alias("d2"), F.col("entity_id").alias("e2"), F.col("start").alias("s2"), F.col("length").alias("l2"), F.col("dist").alias("x2"))
    better = (F.col("doc_id") == F.col("d2")) & (F.col("entity_id") == F.col("e2")) & (F.col("s2") <= F.col("start") + F.col("length") - 1) & (F.col("start") <= F.col("s2") + F.col("l2") - 1)
    rank = lambda d, n, s: F.struct(F.col(d), -F.col(n), F.col(s))
    return matches.join(b, better & (rank("x2", "l2", "s2") < rank("dist", "length", "start")), "left_anti")


def select_best(matches: DataFrame, prefer: str = "closest") -> DataFrame:
    """Greedy non-overlapping choice from left to right within a document.

    Candidates are taken in order of (start, preference); ``longest`` prefers
    long spans, ``closest`` small distances.  A document's matches are sorted in
    their partition and streamed, so no document has to fit in memory.
    """
    if prefer not in ("closest", "longest"):
        raise ValueError(f"unknown preference {prefer}")
    order = ["start", "dist", F.desc("length"), "entity_id"] if prefer == "closest" else ["start", F.desc("length"), "dist", "entity_id"]

    def run(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        doc, free = None, 0
        for f in frames:
            keep = []
            for d, s, n in zip(f["doc_id"].tolist(), f["start"].tolist(), f["length"].tolist()):
                if d != doc:
                    doc, free = d, 0
                keep.append(s >= free)
                if s >= free:
                    free = s + n
            yield f[keep]

    return matches.repartition("doc_id").sortWithinPartitions("doc_id", *order).mapInPandas(run, matches.schema)


def redacted(docs: DataFrame, chosen: DataFrame, tag: str = "[entity]") -> DataFrame:
    """Documents with the spans of non-overlapping ``chosen`` matches replaced by a tag."""
    spans = chosen.groupBy("doc_id").agg(F.array_sort(F.collect_list(F.struct("start", "length"))).alias("spans"))
    piece = lambda acc, s: F.struct(F.concat(acc["out"], F.substring("text", acc["at"], s["start"] - acc["at"]), F.lit(tag)).alias("out"), (s["start"] + s["length"]).alias("at"))
    done = F.aggregate("spans", F.struct(F.lit("").alias("out"), F.lit(1).alias("at")), piece, lambda acc: F.concat(acc["out"], F.substring("text", acc["at"], F.length("text"))))
    return docs.join(spans, "doc_id", "left").select("doc_id", F.when(F.col("spans").isNull(), F.col("text")).otherwise(done).alias("text"))


def entity_summary(matches: DataFrame) -> DataFrame:
    """Mentions, documents, distances and extremes of each entity."""
    return matches.groupBy("entity_id").agg(
        F.count("*").alias("n"), F.countDistinct("doc_id").alias("n_docs"), F.min("dist").alias("min_dist"), F.round(F.avg("dist"), 6).alias("avg_dist"),
        F.count_if(F.col("dist") == 0).alias("n_exact"), F.min_by("doc_id", F.struct("dist", "doc_id")).alias("closest_doc"), F.max("length").alias("max_length"),
    )


def grouping_sets(matches: DataFrame, docs: DataFrame) -> DataFrame:
    """Counts by language and source, by each, and in all (cube over the joined documents)."""
    return matches.join(docs, "doc_id").cube("lang", "source").agg(F.count("*").alias("n"), F.grouping_id().cast("long").alias("level"))


def by_distance(matches: DataFrame, tau: int) -> DataFrame:
    """One column per distance (pivot)."""
    wide = matches.groupBy("entity_id").pivot("dist", list(range(tau + 1))).agg(F.count("doc_id"))
    return wide.select("entity_id", *[F.coalesce(F.col(str(k)), F.lit(0)).alias(f"d{k}") for k in range(tau + 1)])
