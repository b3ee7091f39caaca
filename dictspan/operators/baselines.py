"""Competing methods: brute force, exact lookup, probing, gram index, deletion neighbourhoods."""

from __future__ import annotations

import time
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from dictspan.functions.kernels import codes
from dictspan.functions.share import share, shared_value
from dictspan.functions.text import upto, within
from dictspan.operators.extract import collected, reconciled, search
from dictspan.operators.segindex import build_segment_index
from dictspan.operators.spans import spans_within, travels_whole
from dictspan.plans.session import scratch
from dictspan.sources.tables import chunk_documents, drain, meet, meet_rows, spread

COLUMNS = ("doc_id", "entity_id", "start", "length", "span", "dist")


def kept(frame: DataFrame, name: str) -> DataFrame:
    """What was found among distinct strings, written once: it is counted before it is used."""
    path = scratch(frame.sparkSession, name)
    frame.write.parquet(path)
    return frame.sparkSession.read.schema(frame.schema).parquet(path)


def _spans(docs: DataFrame, shortest: int, longest: int) -> DataFrame:
    """(doc_id, start, length, span) of all spans of these lengths, from short chunks."""
    chunks = chunk_documents(spread(docs), 256, max(1, longest))
    room = F.length("chunk") - F.col("lead")
    at = F.transform(upto(1, F.col("core_len")), lambda i: F.transform(upto(F.lit(max(1, shortest)), F.least(F.lit(longest), room - i + 1)), lambda k: F.struct((F.col("core_start") + i - 1).cast("int").alias("start"), k.alias("length"), F.substring(F.col("chunk"), F.col("lead") + i, k).alias("span"))))
    return chunks.select("doc_id", F.inline(F.flatten(at)))


def _lengths(entities: DataFrame) -> tuple[int, int]:
    r = entities.agg(F.min(F.length("entity")).alias("a"), F.max(F.length("entity")).alias("b")).first()
    return r["a"] or 1, r["b"] or 0


def brute_force(docs: DataFrame, entities: DataFrame, tau: int) -> DataFrame:
    """Every span of an admissible length against every entity (B1), equal windows once in each task.

    Where the dictionary is too large to travel, spans and entities meet on the length.
    """
    if travels_whole(entities):
        return spans_within(docs, entities, tau, "all")
    shortest, longest = _lengths(entities)
    spans = _spans(docs, shortest - tau, longest + tau)
    n = F.length("entity")
    wanted = entities.select("entity_id", "entity", F.explode(upto(F.greatest(F.lit(1), n - tau), n + tau)).alias("length"))
    met = meet(spans, wanted, "length").withColumn("dist", within(F.col("span"), F.col("entity"), tau))
    return met.where("dist >= 0").select(*COLUMNS)


def exact_extract(docs: DataFrame, entities: DataFrame, method: str = "automaton") -> DataFrame:
    """Spans equal to an entity (B2): the search operator on whole entities."""
    whole = build_segment_index(entities, 0)
    hits = search(docs, whole, 0, method)
    return meet(hits, whole.select("seg", "entity_id"), "seg").select("doc_id", "entity_id", F.col("hit_start").alias("start"), F.col("hit_len").alias("length"), F.col("seg").alias("span"), F.lit(0).alias("dist"))


def valid_spans(docs: DataFrame, entities: DataFrame, tau: int) -> DataFrame:
    """Spans whose length admits some entity."""
    shortest, longest = _lengths(entities)
    return _spans(docs, shortest - tau, longest + tau)


def _verified(pairs: DataFrame, entities: DataFrame, tau: int) -> DataFrame:
    """Distinct (doc_id, start, length, span, entity_id) pairs within tau."""
    met = meet(pairs.distinct(), entities, "entity_id")
    ok = F.abs(F.col("length") - F.length("entity")) <= tau
    return met.where(ok).withColumn("dist", within(F.col("span"), F.col("entity"), tau)).where("dist >= 0").select(*COLUMNS)


def probe(docs: DataFrame, entities: DataFrame, tau: int, inner: str = "suffixes") -> DataFrame:
    """Valid spans probed one by one.

    ``substrings`` looks every substring of a span up in the segments;
    ``suffixes`` descends the segment trie from each suffix of the span.
    """
    index = build_segment_index(entities, tau)
    spans = valid_spans(docs, entities, tau)
    if inner == "substrings":
        n = F.col("length")
        subs = F.array_distinct(F.flatten(F.transform(upto(1, n), lambda i: F.transform(upto(1, n - i + 1), lambda k: F.substring(F.col("span"), i, k)))))
        found = meet(spans.select("doc_id", "start", "length", "span", F.explode(subs).alias("seg")), index.select("seg", "entity_id"), "seg")
        return _verified(found.select("doc_id", "start", "length", "span", "entity_id"), entities, tau)
    if inner != "suffixes":
        raise ValueError(f"unknown probing {inner}")
    shared = share(docs.sparkSession, collected(index, tau))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        idx = shared_value(shared)
        for b in batches:
            spans_ = b.column(3).to_pylist()
            parts = [x for s in spans_ for x in (codes(s), np.zeros(1, np.uint32))]
            text = np.concatenate(parts) if parts else np.zeros(0, np.uint32)
            owner = np.repeat(np.arange(len(spans_)), [len(s) + 1 for s in spans_])
            at, seg = idx.automaton.walk(text)
            n = idx.first[seg + 1] - idx.first[seg]
            row = np.repeat(owner[at], n)
            post = np.repeat(idx.first[seg] - (np.cumsum(n) - n), n) + np.arange(int(n.sum()))
            rows = pa.array(row)
            yield pa.RecordBatch.from_arrays([*(b.column(i).take(rows) for i in range(4)), pa.array(idx.entity[post])], ["doc_id", "start", "length", "span", "entity_id"])

    found = spans.select("doc_id", "start", "length", "span").mapInArrow(run, "doc_id long, start int, length int, span string, entity_id long")
    return _verified(found, entities, tau)


def gram_index(entities: DataFrame, q: int) -> DataFrame:
    """Overlapping q-grams of the entities with their place; the same for every tau."""
    n = F.length("entity")
    return entities.select("entity_id", F.posexplode(F.transform(upto(1, n - q + 1), lambda i: F.substring(F.col("entity"), i, F.lit(q)))).alias("place", "gram"))


def gram_extract(docs: DataFrame, entities: DataFrame, tau: int, q: int) -> DataFrame:
    """Voting by q-grams.

    A span within tau of an entity e holds at least |e|-q+1-q*tau of its
    q-grams.  Votes are counted by zones, which overlap so that the votes of any
    span meet in one; zones that reach the number are verified.  Entities whose bound is not positive get no filter and go
    to brute force.  Where the dictionary travels, votes are counted inside the
    tasks, for each distinct window once, and each row of ``docs`` gives its own matches.
    """
    if travels_whole(entities):
        return spans_within(docs, entities, tau, "grams", q)
    bound = F.length("entity") - q + 1 - q * tau
    weak, strong = entities.where(bound <= 0), entities.where(bound > 0)
    longest = _lengths(entities)[1] + tau
    chunks = chunk_documents(spread(docs), 256, longest)
    grams = F.transform(upto(1, F.least(F.col("core_len"), F.length("chunk") - F.col("lead") - q + 1)), lambda i: F.struct((F.col("core_start") + i - 1).cast("int").alias("pos"), F.substring(F.col("chunk"), F.col("lead") + i, F.lit(q)).alias("gram")))
    votes = meet(chunks.select("doc_id", F.inline(grams)), gram_index(strong, q).select("gram", "entity_id").distinct(), "gram").select("doc_id", "entity_id", "pos")
    # votes of one span lie within `reach` of each other, so in one of the zones of twice that width, which overlap by half
    reach = longest - q
    zone = (F.col("pos") / (reach + 1)).cast("int")
    zoned = votes.select("doc_id", "entity_id", "pos", F.explode(F.array(zone, zone - 1)).alias("zone"))
    counted = zoned.groupBy("doc_id", "entity_id", "zone").agg(F.count("*").alias("n"), F.min("pos").alias("a"), F.max("pos").alias("z"))
    full = meet(counted, strong, "entity_id").where(F.col("n") >= bound)
    # the completing vote of a span lies at least `bound` - 1 places behind its first one
    first, last = F.greatest(F.lit(1), F.col("a") + bound - 1 + q - F.length("entity") - tau), F.col("z") - bound + 1
    starts = full.select("doc_id", "entity_id", "entity", F.explode(upto(first, last)).alias("start")).distinct()
    spans = chunks.select("doc_id", "core_start", "core_len", "lead", "chunk")
    near = meet_rows(starts.withColumn("core_start", (F.floor((F.col("start") - 1) / 256) * 256 + 1).cast("int")), spans, ["doc_id", "core_start"])
    at = F.col("lead") + F.col("start") - F.col("core_start") + 1
    n = F.length("entity")
    grown = F.transform(upto(F.greatest(F.lit(1), n - tau), F.least(n + tau, F.length("chunk") - at + 1)), lambda k: F.struct(k.alias("length"), F.substring(F.col("chunk"), at, k).alias("span")))
    found = near.select("doc_id", "entity_id", "entity", "start", F.inline(grown)).withColumn("dist", within(F.col("span"), F.col("entity"), tau)).where("dist >= 0").select(*COLUMNS)
    return found.unionByName(brute_force(docs, weak, tau)).distinct()


def _variants(s, limit: int | None = None):
    """The string and what is left of it when one character is deleted."""
    n = F.length(s)
    cut = F.transform(upto(1, n), lambda i: F.concat(F.when(i > 1, F.substring(s, F.lit(1), i - 1)).otherwise(F.lit("")), F.substring(s, i + 1, n)))
    return F.array_distinct(F.concat(F.array(s), cut))


def neighborhood_index(entities: DataFrame, tau: int, prefix_len: int) -> DataFrame:
    """One-deletion variants of the first ``prefix_len`` characters of floor(tau/2)+1 pieces."""
    pieces = build_segment_index(entities, tau // 2)
    head = F.substring(F.col("seg"), F.lit(1), F.lit(prefix_len))
    return pieces.select("entity_id", "seg_no", "seg_start", F.length(head).alias("head_len"), F.explode(_variants(head)).alias("variant"))


def neighborhood_extract(docs: DataFrame, entities: DataFrame, tau: int, prefix_len: int) -> DataFrame:
    """Deletion neighbourhoods.

    With floor(tau/2)+1 pieces one piece has at most one edit, so a variant of
    its head meets a variant of a text window of nearly the same length that is
    shifted by at most tau.  A dictionary that travels is met by hashes inside
    the tasks, where each row of ``docs`` gives its own matches.
    """
    if travels_whole(entities):
        return spans_within(docs.where("doc_id is not null"), entities, tau, "neighbourhoods", prefix_len)
    index = neighborhood_index(entities, tau, prefix_len)
    heads = [r[0] for r in index.select("head_len").distinct().collect()]
    sizes = sorted({k for h in heads for k in (h - 1, h, h + 1) if k > 0})
    longest = _lengths(entities)[1] + 2 * tau
    chunks = chunk_documents(spread(docs), 256, 2 * longest)
    window = F.transform(upto(1, F.col("core_len")), lambda i: F.transform(F.array(*[F.lit(k) for k in sizes]), lambda k: F.struct(i.alias("i"), F.substring(F.col("chunk"), F.col("lead") + i, k).alias("w"))))
    windows = chunks.select("doc_id", "core_start", F.inline(F.flatten(window)))
    # equal windows meet the index once, and only places travel; the text is joined back afterwards
    met = meet(windows.select("w").distinct().select("w", F.explode(_variants(F.col("w"))).alias("variant")), index, "variant").select("w", "entity_id", "seg_start").distinct()
    at = (F.col("core_start") + F.col("i") - F.col("seg_start")).cast("int")
    places = meet(windows, kept(met, "met"), "w").select("doc_id", "core_start", "entity_id", at.alias("at")).distinct()
    starts = places.select("doc_id", "core_start", "entity_id", F.explode(upto(F.greatest(F.lit(1), F.col("at") - tau), F.col("at") + tau)).alias("start")).distinct()
    near = meet(meet_rows(starts, chunks.select("doc_id", "core_start", "lead", "chunk"), ["doc_id", "core_start"]), entities, "entity_id")
    n, first = F.length("entity"), F.col("lead") + F.col("start") - F.col("core_start") + 1
    grown = F.transform(upto(F.greatest(F.lit(1), n - tau), F.least(n + tau, F.length("chunk") - first + 1)), lambda k: F.struct(k.alias("length"), F.substring(F.col("chunk"), first, k).alias("span")))
    found = near.where(first >= 1).select("doc_id", "entity_id", "entity", "start", F.inline(grown)).withColumn("dist", within(F.col("span"), F.col("entity"), tau)).where("dist >= 0")
    return found.select(*COLUMNS).distinct()


def span_join(docs: DataFrame, entities: DataFrame, tau: int) -> DataFrame:
    """Similarity join of the distinct valid spans with the dictionary (B8): segment filter, then distance.

    Where the dictionary travels, spans are made distinct in their task, as prefixes of windows.
    """
    if travels_whole(entities):
        return spans_within(docs, entities, tau, "pieces")
    spans = valid_spans(docs, entities, tau)
    distinct = spans.select("span").distinct()
    index = build_segment_index(entities, tau).select("entity_id", "seg", "seg_start", "ent_len")
    # a piece can be shifted by at most tau in a span within tau
    keys = index.groupBy("entity_id", "ent_len").agg(F.collect_list(F.struct("seg", "seg_start")).alias("pieces"))
    sized = keys.select("entity_id", "pieces", F.explode(upto(F.greatest(F.lit(1), F.col("ent_len") - tau), F.col("ent_len") + tau)).alias("length"))
    near = meet(distinct.withColumn("length", F.length("span")), sized, "length")
    held = F.exists("pieces", lambda p: F.exists(upto(F.greatest(F.lit(1), p["seg_start"] - tau), p["seg_start"] + tau), lambda i: F.substring(F.col("span"), i, F.length(p["seg"])) == p["seg"]))
    pairs = meet(near.where(held), entities, "entity_id").withColumn("dist", within(F.col("span"), F.col("entity"), tau)).where("dist >= 0").select("span", "entity_id", "dist")
    return meet(spans, kept(pairs, "pairs"), "span").select(*COLUMNS)


def membership_filter(docs: DataFrame, entities: DataFrame, tau: int, bits: int = 20) -> DataFrame:
    """Documents that may hold a segment, by one hash table of segment heads of the least segment length.

    A cheap counterpart of membership checking: no false negatives.
    """
    index = build_segment_index(entities, tau)
    k = index.agg(F.min(F.length("seg"))).first()[0] or 1
    heads = index.select(F.pmod(F.xxhash64(F.substring("seg", 1, k)), F.lit(1 << bits)).alias("h")).distinct()
    chunks = chunk_documents(spread(docs), 256, k)
    room = F.length("chunk") - F.col("lead")
    seen = chunks.select("doc_id", F.explode(F.transform(upto(1, F.least(F.col("core_len"), room - k + 1)), lambda i: F.pmod(F.xxhash64(F.substring(F.col("chunk"), F.col("lead") + i, F.lit(k))), F.lit(1 << bits)))).alias("h"))
    return docs.join(seen.join(F.broadcast(heads), "h", "left_semi").select("doc_id").distinct(), "doc_id", "left_semi")


def top_entities(matches: DataFrame, k: int) -> DataFrame:
    """The k entities with matches in most documents; ties by id."""
    return matches.groupBy("entity_id").agg(F.countDistinct("doc_id").alias("n_docs"), F.count("*").alias("n_matches")).orderBy(F.desc("n_docs"), "entity_id").limit(k)


def tune(method: Callable[[DataFrame, DataFrame, int, int], DataFrame], docs: DataFrame, entities: DataFrame, tau: int, grid: list[int], repeats: int = 1) -> list[tuple[int, float]]:
    """(parameter, seconds) of each value of the grid, fastest first."""
    out = []
    for value in grid:
        times = []
        for _ in range(repeats):
            began = time.perf_counter()
            drain(method(docs, entities, tau, value))
            times.append(time.perf_counter() - began)
        out.append((value, sorted(times)[len(times) // 2]))
    return sorted(out, key=lambda x: x[1])


def methods() -> dict[str, Callable[[DataFrame, DataFrame, int], DataFrame]]:
    """All complete methods by name, with default parameters."""
    from dictspan.operators.extract import extract_with

    def engine(search_: str, extension: str):
        return lambda d, e, t: extract_with(d, build_segment_index(e, t), t, search_, extension)

    return {
        "brute force": brute_force,
        "plain": engine("automaton", "plain"),
        "plain, walk": engine("walk", "plain"),
        "plain, relational": engine("join", "plain"),
        "subtrie": engine("automaton", "subtrie"),
        "shared": engine("automaton", "shared"),
        "probe substrings": lambda d, e, t: probe(d, e, t, "substrings"),
        "probe suffixes": lambda d, e, t: probe(d, e, t, "suffixes"),
        "grams, q=2": lambda d, e, t: gram_extract(d, e, t, 2),
        "grams, q=3": lambda d, e, t: gram_extract(d, e, t, 3),
        "neighborhoods": lambda d, e, t: neighborhood_extract(d, e, t, 3),
        "span join": span_join,
    }


__all__ = ["brute_force", "exact_extract", "valid_spans", "probe", "gram_index", "gram_extract", "neighborhood_index", "neighborhood_extract", "span_join", "membership_filter", "top_entities", "tune", "methods", "reconciled"]
