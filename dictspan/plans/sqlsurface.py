"""SQL functions and views of the extractor."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.functions import pandas_udf, udtf
from pyspark.sql.types import ArrayType, IntegerType, LongType

from dictspan.functions.kernels import bands, codes, padded
from dictspan.functions.share import share, shared_value
from dictspan.operators.extract import Index, collected
from dictspan.operators.segindex import build_segment_index
from dictspan.sources.fixtures import EVENTS, brute_force_sql
from dictspan.sources.tables import load_table


def register_functions(spark: SparkSession) -> None:
    """``even_split(entity, tau)`` and ``edit_within(a, b, tau)``, made of built-in functions only."""
    spark.sql("""CREATE OR REPLACE TEMPORARY FUNCTION even_split(entity STRING, tau INT) RETURNS ARRAY<STRING>
        RETURN CASE WHEN length(entity) > tau THEN transform(sequence(0, tau), i -> substring(entity,
            CAST(i * (length(entity) DIV (tau + 1)) + least(i, length(entity) % (tau + 1)) + 1 AS INT),
            CAST(length(entity) DIV (tau + 1) + IF(i < length(entity) % (tau + 1), 1, 0) AS INT))) END""")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION edit_within(a STRING, b STRING, tau INT) RETURNS BOOLEAN RETURN levenshtein(a, b) <= tau")


@pandas_udf(ArrayType(IntegerType()))
def band_distances(a: pd.Series, b: pd.Series, tau: pd.Series) -> pd.Series:
    """Distances of ``a`` to the prefixes of ``b`` of length(a)-tau to length(a)+tau characters; above tau, tau+1."""
    out = [None] * len(a)
    for t in sorted(set(int(x) for x in tau)):
        rows = [i for i in range(len(a)) if int(tau.iloc[i]) == t and a.iloc[i] is not None and b.iloc[i] is not None]
        if not rows:
            continue
        rest, size = padded([a.iloc[i] for i in rows], 1)
        parts = [codes(b.iloc[i]) for i in rows]
        at = np.concatenate([[0], np.cumsum([len(p) + 1 for p in parts])])[:-1]
        text = np.concatenate([x for p in parts for x in (p, np.zeros(1, np.uint32))])
        found, _ = bands(rest, size, text, at, 1, np.array([len(p) for p in parts]), np.full(len(rows), t), t)
        for i, band in zip(rows, np.minimum(found, t + 1).tolist()):
            out[i] = band
    return pd.Series(out)


@pandas_udf(LongType())
def segment_weight(occurrences: pd.Series) -> int:
    """Aggregate: sum of occurrences; the built-in sum does the same in the JVM."""
    return int(occurrences.sum())


def register_dictionary(spark: SparkSession, index: DataFrame, tau: int, name: str = "approx_extract") -> None:
    """A table function ``name(text)``: matches of the dictionary in a text, for lateral joins."""
    shared = share(spark, collected(index, tau))

    class Extract:
        def __init__(self):
            self.index: Index = shared_value(shared)

        def eval(self, text: str) -> Iterator[tuple[int, int, int, str, int]]:
            idx = self.index
            if not text:
                return
            c = np.concatenate([codes(text), np.zeros(1, np.uint32)])
            at, seg = idx.hits(c, "walk")
            if not len(at):
                return
            hit, post, start, length, dist, _ = idx.extended(c, at, seg, at, len(text) - at - idx.seg_len[seg], "plain")
            best: dict[tuple[int, int, int], int] = {}
            for e, s, n, d in zip(idx.entity[post].tolist(), start.tolist(), length.tolist(), dist.tolist()):
                if n > 0:
                    best[e, s, n] = min(d, best.get((e, s, n), d))
            for (e, s, n), d in best.items():
                yield e, s + 1, n, text[s : s + n], d

    spark.udtf.register(name, udtf(Extract, returnType="entity_id long, start int, length int, span string, dist int"))


def register_views(spark: SparkSession, sf_dir: str) -> None:
    """Temporary views of the given tables and of the dictionary's segments."""
    for name in ("documents", "benchmark", "events", "pages", "conversations", "labels"):
        load_table(spark, sf_dir, name).createOrReplaceTempView(name)


def surface_queries() -> dict:
    """name -> (query, SQL or None)."""
    e1 = brute_force_sql(EVENTS, 1) + "SELECT doc_id, entity_id, start, length, span, dist FROM matches"

    def lateral(s, d):
        register_dictionary(s, build_segment_index(EVENTS.entities(s, d), 1), 1)
        EVENTS.documents(s, d).createOrReplaceTempView("event_texts")
        return s.sql("SELECT t.doc_id, m.entity_id, m.start, m.length, m.span, m.dist FROM event_texts t, LATERAL approx_extract(t.text) m")

    def split(s, d):
        register_functions(s)
        load_table(s, d, "part", ["p_name"]).createOrReplaceTempView("part_names")
        return s.sql("SELECT DISTINCT p_name, array_join(even_split(p_name, 2), '|') AS pieces FROM part_names")

    def within(s, d):
        register_functions(s)
        load_table(s, d, "events", ["event_type"]).createOrReplaceTempView("event_types")
        return s.sql("SELECT event_type, count_if(edit_within(event_type, 'purchse', 1)) AS n FROM event_types GROUP BY event_type")

    def distances(s, d):
        t = load_table(s, d, "part", ["p_name"]).distinct()
        return t.select("p_name", F.array_join(band_distances(F.lit("small ring"), F.col("p_name"), F.lit(2)), ",").alias("band"))

    def weight(s, d):
        t = load_table(s, d, "events", ["event_type", "event_id"])
        return t.groupBy("event_type").agg(segment_weight(F.length("event_type")).alias("w"))

    pieces = "SELECT DISTINCT p_name, substring(p_name, 1, a) || '|' || substring(p_name, a + 1, b) || '|' || substring(p_name, a + b + 1) AS pieces FROM (SELECT p_name, length(p_name) // 3 + (length(p_name) % 3 > 0)::INT AS a, length(p_name) // 3 + (length(p_name) % 3 > 1)::INT AS b FROM part)"
    band = "SELECT p_name, string_agg(CASE WHEN k > length(p_name) THEN 3 ELSE least(3, levenshtein('small ring', left(p_name, k))) END::VARCHAR, ',' ORDER BY k) AS band FROM (SELECT DISTINCT p_name FROM part), (SELECT unnest(generate_series(8, 12))::INT AS k) GROUP BY 1"
    return {
        "sql_lateral_extract_e": (lateral, e1),
        "sql_even_split": (split, pieces),
        "sql_edit_within": (within, "SELECT event_type, count(*) FILTER (levenshtein(event_type, 'purchse') <= 1) AS n FROM events GROUP BY 1"),
        "sql_band_distances": (distances, band),
        "sql_segment_weight": (weight, "SELECT event_type, sum(length(event_type))::BIGINT AS w FROM events GROUP BY 1"),
    }
