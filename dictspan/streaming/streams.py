"""Extraction and mention statistics on streams.

The dictionary is static; its index is built once and broadcast.  Stateful
parts keep counters and time stamps only, never text.
"""

from __future__ import annotations

import uuid
from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from dictspan.operators.extract import Index, collected, extract_with, kernel_matches
from dictspan.operators.metrics import candidates_from_weights
from dictspan.operators.partition import split_dp
from dictspan.operators.segindex import build_segment_index
from dictspan.operators.weights import weights_shared
from dictspan.plans.extractor import weighed
from dictspan.plans.session import scratch, shared_folder
from dictspan.sources.fixtures import EVENTS, TYPOS, brute_force_sql
from dictspan.sources.tables import load_table


def table_stream(spark: SparkSession, sf_dir: str, name: str, columns: list[str]) -> DataFrame:
    """A table as a stream of its files; times without a zone are read in the session's, as watermarks ask."""
    schema = spark.read.parquet(f"{sf_dir}/{name}.parquet").schema
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", 64).parquet(f"{sf_dir}/{name}.parquet*").select(*(F.col(c).cast("timestamp") if kind == "timestamp_ntz" else F.col(c) for c, kind in ((c, schema[c].dataType.simpleString()) for c in columns)))


def finished(stream: DataFrame, mode: str = "append", each: Callable[[DataFrame], DataFrame] | None = None) -> DataFrame:
    """Run a stream over what is available and read back what it wrote.

    Batches are written under their number, so a batch that is run again after
    a failure replaces itself.  In complete mode the last batch is the result.
    """
    spark = stream.sparkSession
    folder = f"{shared_folder(spark)}/stream-{uuid.uuid4().hex}"
    seen: list[int] = []

    def write(batch: DataFrame, number: int) -> None:
        (each(batch) if each else batch).write.mode("overwrite").parquet(f"{folder}/out/batch={number}")
        seen.append(number)

    query = stream.writeStream.outputMode(mode).trigger(availableNow=True).option("checkpointLocation", f"{folder}/log").foreachBatch(write).start()
    query.awaitTermination()
    if not seen:
        empty = spark.createDataFrame([], stream.schema)
        return each(empty) if each else empty
    if mode == "complete":
        return spark.read.parquet(f"{folder}/out/batch={seen[-1]}")
    return spark.read.option("basePath", f"{folder}/out").parquet(f"{folder}/out").drop("batch")


def extract_stream(docs: DataFrame, index: Index) -> DataFrame:
    """Stateless extraction; a match that straddles pieces of a very long text may come twice."""
    return kernel_matches(docs, index)


def mentions(events: DataFrame, tau: int = 1) -> DataFrame:
    """Events whose type is within ``tau`` edits of a misspelt word, one row per word."""
    words = F.array(*[F.struct(F.lit(i).cast("long").alias("entity_id"), F.lit(w).alias("entity")) for i, w in enumerate(TYPOS)])
    rows = events.select("*", F.inline(words))
    return rows.where(F.levenshtein("event_type", "entity", tau) >= 0).drop("entity")


def windowed(found: DataFrame, length: str, slide: str | None = None, late: str = "1 hour") -> DataFrame:
    """Mentions of each word in tumbling or sliding windows of event time."""
    w = F.window("ts", length, slide) if slide else F.window("ts", length)
    counts = found.withWatermark("ts", late).groupBy(w.alias("w"), "entity_id").agg(F.count("*").alias("n"))
    return counts.select(F.col("w.start").cast("timestamp_ntz").alias("window_start"), "entity_id", "n")


def sessions(found: DataFrame, gap: str = "30 minutes", late: str = "1 hour") -> DataFrame:
    """Mentions of each user in sessions."""
    counts = found.withWatermark("ts", late).groupBy(F.session_window("ts", gap).alias("w"), "user_id").agg(F.count("*").alias("n"))
    return counts.select(F.col("w.start").cast("timestamp_ntz").alias("session_start"), "user_id", "n")


def running_state(found: DataFrame) -> DataFrame:
    """First and last time and number of mentions of each word, kept as state; one row per word and batch."""

    def update(key: tuple, frames: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        first, last, n = state.get if state.exists else (None, None, 0)
        for f in frames:
            micros = f["ts"].astype("datetime64[us]").astype("int64")
            lo, hi = int(micros.min()), int(micros.max())
            first, last, n = lo if first is None else min(first, lo), hi if last is None else max(last, hi), n + len(f)
        state.update((first, last, n))
        yield pd.DataFrame({"entity_id": [key[0]], "first_us": [first], "last_us": [last], "n": [n]})

    return found.select("entity_id", "ts").groupBy("entity_id").applyInPandasWithState(update, "entity_id long, first_us long, last_us long, n long", "first_us long, last_us long, n long", "update", GroupStateTimeout.NoTimeout)


def evolving_weights(docs: DataFrame, entities: DataFrame, tau: int) -> DataFrame:
    """Dictionary weights of a stream: counts of each batch, added up where they are read.

    Strings are counted inside the tasks; only where the trie of the dictionary
    is too large do they meet the batch in a join.
    """
    counted = finished(docs, each=lambda batch: weighed(lambda s: weights_shared(batch, entities, tau, s)))
    return counted.groupBy("gram").agg(F.sum("weight").alias("weight"))


def drifted(current: int, best: int, factor: float = 1.5) -> bool:
    """Whether the plan in use leaves so many more candidates than the best one that a new plan is due."""
    return current > factor * max(best, 1)


def resplits(docs: DataFrame, entities: DataFrame, tau: int, factor: float = 1.5) -> DataFrame:
    """(batch, current, best, resplit): candidates of the plan in use and of the best plan after each batch.

    Weights are added up batch by batch in a table; the split starts even and
    is computed anew only when it has drifted.
    """
    spark = docs.sparkSession
    folder = scratch(spark, "weights")
    plan_in_use: list[DataFrame | None] = [None]
    rows: list[tuple] = []

    def step(batch: DataFrame, number: int) -> None:
        weights_shared(batch, entities, tau, "join").write.mode("overwrite").parquet(f"{folder}/weights/batch={number}")
        weights = spark.read.parquet(f"{folder}/weights").groupBy("gram").agg(F.sum("weight").alias("weight"))
        plan = split_dp(entities, weights, tau)
        cost = lambda p: candidates_from_weights(build_segment_index(entities, tau, p), weights).first()["candidates"]
        current, best = cost(plan_in_use[0]), cost(plan)
        due = drifted(current, best, factor)
        if due:
            plan.write.mode("overwrite").parquet(f"{folder}/plan-{number}")
            plan_in_use[0] = spark.read.parquet(f"{folder}/plan-{number}")
        rows.append((number, current, best, due))

    docs.writeStream.trigger(availableNow=True).option("checkpointLocation", f"{folder}/log").foreachBatch(step).start().awaitTermination()
    return spark.createDataFrame(rows, "batch long, current long, best long, resplit boolean")


def late_rows(events: DataFrame, delay: str, width: str = "1 hour") -> DataFrame:
    """(n_rows, n_counted, n_late): rows of a stream, those that windows still took, and those behind the watermark."""
    total = finished(events.select("event_id")).agg(F.count("*").alias("n_rows"))
    counted = events.withWatermark("ts", delay).groupBy(F.window("ts", width).alias("w")).agg(F.count("*").alias("n")).select(F.col("w.start").alias("start"), "n")
    taken = finished(counted, "update").groupBy("start").agg(F.max("n").alias("n")).agg(F.coalesce(F.sum("n"), F.lit(0)).alias("n_counted"))
    return total.join(taken, F.lit(True)).select("n_rows", "n_counted", (F.col("n_rows") - F.col("n_counted")).alias("n_late"))


def in_files(spark: SparkSession, sf_dir: str, name: str, columns: list[str], key: str, files: int) -> DataFrame:
    """A table as a stream of several batches: its rows by remainders of the key, one file each."""
    path, table = scratch(spark, "files"), load_table(spark, sf_dir, name, columns)
    table = table.select(*(F.col(c).cast("timestamp") if kind == "timestamp_ntz" else F.col(c) for c, kind in table.dtypes))
    for k in range(files):
        table.where(F.pmod(F.col(key), F.lit(files)) == k).coalesce(1).write.mode("append").parquet(path)
    return spark.readStream.schema(table.schema).option("maxFilesPerTrigger", 1).parquet(path)


_EVENT_COLUMNS = ["event_id", "ts", "user_id", "event_type", "props"]
_MENTIONS = "WITH words AS (SELECT * FROM (VALUES " + ", ".join(f"({i}::BIGINT, '{w}')" for i, w in enumerate(TYPOS)) + ") t(entity_id, entity)), men AS (SELECT events.*, entity_id FROM events, words WHERE levenshtein(event_type, entity) <= 1) "


def stream_queries() -> dict:
    """name -> (query, SQL or None)."""

    def events(s, d):
        return table_stream(s, d, "events", _EVENT_COLUMNS)

    def extraction(s, d):
        index = build_segment_index(EVENTS.entities(s, d), 1)
        docs = events(s, d).select(F.col("event_id").alias("doc_id"), F.concat("event_type", F.lit(" "), "props").alias("text"))
        return finished(docs, each=lambda batch: extract_with(batch, index, 1))

    def stateless(s, d):
        docs = events(s, d).select(F.col("event_id").alias("doc_id"), F.concat("event_type", F.lit(" "), "props").alias("text"))
        return finished(extract_stream(docs, collected(build_segment_index(EVENTS.entities(s, d), 1), 1)))

    def repeated(s, d):
        twice = events(s, d).unionByName(events(s, d)).withWatermark("ts", "60 days")
        return finished(twice.dropDuplicatesWithinWatermark(["event_id"])).agg(F.count("*").alias("n"), F.countDistinct("event_id").alias("n_ids"))

    def labelled(s, d):
        joined = mentions(events(s, d)).join(load_table(s, d, "labels"), F.col("event_id") == F.col("doc_id"))
        return finished(joined.select("event_id", "entity_id", "quality", "toxic"))

    def interval(s, d):
        a = mentions(events(s, d)).select(F.col("event_id").alias("mention"), "entity_id", F.col("user_id").alias("u"), F.col("ts").alias("at")).withWatermark("at", "1 hour")
        b = events(s, d).where("event_type = 'purchase'").select(F.col("event_id").alias("purchase"), "user_id", "ts").withWatermark("ts", "1 hour")
        return finished(a.join(b, F.expr("u = user_id AND ts > at AND ts <= at + INTERVAL 2 HOURS")).select("mention", "entity_id", "purchase"))

    def weights(s, d):
        docs = events(s, d).select(F.col("event_id").alias("doc_id"), F.concat("event_type", F.lit(" "), "props").alias("text"))
        return evolving_weights(docs, EVENTS.entities(s, d), 1)

    def state(s, d):
        rows = finished(running_state(mentions(events(s, d))), "update")
        return rows.groupBy("entity_id").agg(F.min("first_us").alias("first_us"), F.max("last_us").alias("last_us"), F.max("n").alias("n"))

    e1 = brute_force_sql(EVENTS, 1) + "SELECT doc_id, entity_id, start, length, span, dist FROM matches"
    weights_sql = f"WITH ents AS ({EVENTS.entities_sql}), docs AS ({EVENTS.documents_sql}), places AS (SELECT text, unnest(generate_series(1, length(text)))::INT AS pos FROM docs), grams AS (SELECT substring(text, pos, k) AS gram FROM places, (SELECT unnest(generate_series(1, 6))::INT AS k) WHERE pos + k - 1 <= length(text)), wanted AS (SELECT DISTINCT substring(entity, a, k) AS gram FROM ents, LATERAL (SELECT unnest(generate_series(1, length(entity)))::INT AS a), (SELECT unnest(generate_series(1, 6))::INT AS k) WHERE a + k - 1 <= length(entity)) SELECT gram, count(*) AS weight FROM grams JOIN wanted USING (gram) GROUP BY gram"
    return {
        "stream_extract_e": (extraction, e1),
        "stream_stateless_e": (stateless, e1),
        "stream_tumbling": (lambda s, d: finished(windowed(mentions(events(s, d)), "6 hours"), "complete"), _MENTIONS + "SELECT time_bucket(INTERVAL 6 HOURS, ts, TIMESTAMP '1970-01-01')::TIMESTAMP AS window_start, entity_id, count(*) AS n FROM men GROUP BY ALL"),
        "stream_sliding": (lambda s, d: finished(windowed(mentions(events(s, d)), "6 hours", "2 hours"), "complete"), _MENTIONS + ", shifts AS (SELECT unnest(range(3))::INT AS k) SELECT (time_bucket(INTERVAL 2 HOURS, ts, TIMESTAMP '1970-01-01') - k * INTERVAL 2 HOURS)::TIMESTAMP AS window_start, entity_id, count(*) AS n FROM men, shifts GROUP BY ALL"),
        "stream_sessions": (lambda s, d: finished(sessions(mentions(events(s, d))), "complete"), _MENTIONS + ", g AS (SELECT *, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts) < INTERVAL 30 MINUTES THEN 0 ELSE 1 END AS fresh FROM men), h AS (SELECT *, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts, event_id, entity_id ROWS UNBOUNDED PRECEDING) AS k FROM g) SELECT min(ts)::TIMESTAMP AS session_start, user_id, count(*) AS n FROM h GROUP BY user_id, k"),
        "stream_dedup": (repeated, "SELECT count(*) AS n, count(DISTINCT event_id) AS n_ids FROM events"),
        "stream_static_join": (labelled, _MENTIONS + "SELECT event_id, entity_id, quality, toxic FROM men JOIN labels ON event_id = doc_id"),
        "stream_interval_join": (interval, _MENTIONS + "SELECT m.event_id AS mention, entity_id, p.event_id AS purchase FROM men m JOIN events p ON p.user_id = m.user_id AND p.event_type = 'purchase' AND p.ts > m.ts AND p.ts <= m.ts + INTERVAL 2 HOURS"),
        "stream_weights_e": (weights, weights_sql),
        "stream_resplit_e": (lambda s, d: resplits(in_files(s, d, "events", ["event_id", "event_type", "props"], "event_id", 3).select(F.col("event_id").alias("doc_id"), F.concat("event_type", F.lit(" "), "props").alias("text")), EVENTS.entities(s, d), 1), None),
        "stream_late_rows": (lambda s, d: late_rows(in_files(s, d, "events", ["event_id", "ts"], "event_id", 3), "1 day"), None),
        "stream_state": (state, _MENTIONS + "SELECT entity_id, epoch_us(min(ts)) AS first_us, epoch_us(max(ts)) AS last_us, count(*) AS n FROM men GROUP BY 1"),
    }
