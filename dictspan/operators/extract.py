"""Search and extension: all spans of the documents within tau edits of an entity.

Two engines give the same matches.  The kernel engine sends the index to the
executors, finds the segments of a text in one pass and extends them in numpy;
texts never leave their partition, where what several hits found is reconciled, and nothing is
shuffled.  The relational engine meets windows of short chunks with
the index in a join and extends with built-in functions; its index may have any
size.
"""

from __future__ import annotations

from collections.abc import Iterator
from functools import cached_property

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from dictspan.functions.kernels import BLOCK, Remainders, SegmentAutomaton, bands, bounded, codes, combined, narrow, padded, shared_bands, subtrie_bands
from dictspan.functions.share import share, shared_value
from dictspan.functions.text import upto, within
from dictspan.sources.tables import chunk_documents, meet, meet_rows, spread, travels

MATCHES = "doc_id long, entity_id long, start int, length int, span string, dist int"
HITS = "doc_id long, hit_start int, hit_len int, seg string"
#: Index rows, and bytes of its tables, that may travel to the executors.
INDEX_ROWS, INDEX_BYTES = 2_000_000, 1 << 30
#: Characters that a kernel works on at once, and candidates it extends at once.
TEXT, CANDIDATES = 1 << 18, 1 << 17
#: Candidates that a hit with many counts for where they share bands.
EACH = {"subtrie": 256, "shared": 16}
#: Core of a chunk in the relational engine.
CORE = 256


def code_matrix(column: pa.ChunkedArray) -> tuple[np.ndarray, np.ndarray]:
    """`padded` of a column, without its strings all being held."""
    size = pc.utf8_length(column).to_numpy().astype(np.int32)
    most = int(size.max()) if len(size) else 0
    parts = [narrow(padded(column.slice(lo, BLOCK).to_pylist(), max(1, most))[0]) for lo in range(0, len(size), BLOCK)]
    return np.concatenate(parts) if parts else np.zeros((0, 1), np.uint8), size


class Index:
    """Segments, postings and remainders as arrays, from a table (seg, entity_id, seg_no, left_rev, right_part)."""

    def __init__(self, rows: pa.Table, tau: int):
        self.tau = tau
        named = rows.column("seg").combine_chunks().dictionary_encode()
        by = pc.sort_indices(named.dictionary)
        self.segs = named.dictionary.take(by)
        number = np.empty(len(by), np.int32)
        number[by.to_numpy()] = np.arange(len(by))
        segment, entity = number[named.indices.to_numpy()], rows.column("entity_id").to_numpy()
        place = np.lexsort((rows.column("seg_no").to_numpy(), entity, segment))
        self.seg_len = pc.utf8_length(self.segs).to_numpy().astype(np.int64)
        self.segment, self.entity = segment[place], entity[place]
        self.first = np.searchsorted(self.segment, np.arange(len(self.segs) + 1))
        self.left, self.left_len = (x[place] for x in code_matrix(rows.column("left_rev")))
        self.right, self.right_len = (x[place] for x in code_matrix(rows.column("right_part")))
        self.halo = int((self.left_len + self.right_len + self.seg_len[self.segment]).max()) + tau if len(place) else tau
        self.left_rest = self.right_rest = None

    @cached_property
    def automaton(self) -> SegmentAutomaton:
        return SegmentAutomaton.build(self.segs.to_pylist())

    def __getstate__(self) -> dict:
        return self.__dict__ | {"automaton": self.automaton}

    def kept(self, search: str, extension: str) -> "Index":
        """With those arrays only that this search and this extension read."""
        out = object.__new__(Index)
        vars(out).update(vars(self) | {"automaton": SegmentAutomaton.build(self.segs.to_pylist()).kept(search)})
        if extension != "plain":
            for side in ("left", "right"):
                rest = Remainders(self.segment, (getattr(self, side), getattr(self, f"{side}_len")), len(self.segs))
                setattr(out, f"{side}_rest", rest.tries() if extension == "subtrie" else rest.lists())
            if extension == "subtrie":
                for rest in (out.left_rest, out.right_rest):
                    rest.lcp = rest.segment = rest.first = None
            out.left = out.right = None
            # postings of short or repeated right remainders, which may all be alive on the right
            rest = out.right_rest
            often = np.diff(rest.entry_first)
            crowd = np.where((often > 1) | (rest.size <= 2 * self.tau), often, 0)
            out.crowd = np.bincount(self.segment, crowd[rest.entry] / often[rest.entry], len(self.segs)).astype(np.int64)
        out.segs = out.segment = None
        return out

    def batches(self, seg: np.ndarray, extension: str) -> list[np.ndarray]:
        """Groups of hits that are extended at once."""
        n = self.first[seg + 1] - self.first[seg]
        return bounded(n if extension == "plain" else np.minimum(n, EACH[extension]) + self.crowd[seg], CANDIDATES)

    def hits(self, text: np.ndarray, search: str) -> tuple[np.ndarray, np.ndarray]:
        return self.automaton.walk(text) if search == "walk" else self.automaton.scan(text)

    def extended(self, text: np.ndarray, at: np.ndarray, seg: np.ndarray, before: np.ndarray, after: np.ndarray, extension: str, bucketed: bool = True, tighten: bool = True) -> tuple[np.ndarray, ...]:
        """(hit, posting, start, length, distance) and the work done, for hits at ``at``.

        ``before`` and ``after`` count the characters of the document around the hit.
        """
        tau, end = self.tau, at + self.seg_len[seg]
        if extension == "plain":
            n = self.first[seg + 1] - self.first[seg]
            hit = np.repeat(np.arange(len(at)), n)
            post = np.repeat(self.first[seg] - (np.cumsum(n) - n), n) + np.arange(int(n.sum()))
            right, work = bands(self.right[post], self.right_len[post], text, end[hit], 1, after[hit], np.full(len(hit), tau), tau)
            best = right.min(1)
            ok = best <= tau
            hit, post, right, best = hit[ok], post[ok], right[ok], best[ok]
            bound = tau - best if tighten else np.full(len(hit), tau)
            left, more = bands(self.left[post], self.left_len[post], text, at[hit] - 1, -1, before[hit], bound, tau)
            work = {"candidates": int(n.sum()), "arrays": work["arrays"] + more["arrays"], "dropped": work["stopped"] + more["stopped"]}
        else:
            run = subtrie_bands if extension == "subtrie" else shared_bands
            hit, post, right, work = run(self.right_rest, seg, text, end, 1, after, tau)
            ok = right.min(1) <= tau
            hit, post, right = hit[ok], post[ok], right[ok]
            # on the other side only pairs that are alive count, which are few even where all entities share a piece
            alive, place = np.unique(hit, return_inverse=True)
            l_hit, l_post, left, more = run(self.left_rest, seg[alive], text, at[alive] - 1, -1, before[alive], tau, np.sort(place * len(self.entity) + post))
            key, l_key = hit * len(self.entity) + post, alive[l_hit] * len(self.entity) + l_post
            _, a, b = np.intersect1d(key, l_key, assume_unique=True, return_indices=True)
            hit, post, right, left = hit[a], post[a], right[a], left[b]
            work = {"candidates": int((self.first[seg + 1] - self.first[seg]).sum()), "arrays": work["arrays"] + more["arrays"], "dropped": work["pruned"] + more["pruned"]}
        row, ls, rs, dist = combined(left, right, tau, bucketed)
        hit, post = hit[row], post[row]
        start = at[hit] - self.left_len[post] - ls
        length = end[hit] + self.right_len[post] + rs - start
        return hit, post, start, length, dist, work


def table_bytes(strings: DataFrame, column: str, tables: int = 2, shared: bool = False) -> int:
    """Most bytes of the automaton of a column of strings: each of its tables holds a link for each (node, character).

    Every character is taken for a node, or only each distinct prefix where they
    are ``shared``, which costs a shuffle of hashes.
    """
    if shared:
        prefix = F.transform(upto(1, F.length(column)), lambda k: F.xxhash64(k, F.substring(F.col(column), F.lit(1), k)))
        nodes = strings.select(F.explode(prefix).alias("h")).distinct().count()
    else:
        nodes = strings.agg(F.sum(F.length(column))).first()[0] or 0
    alphabet = strings.select(F.explode(F.array_distinct(F.split(column, ""))).alias("c")).distinct().count()
    return (nodes + 1) * (4 * tables * (alphabet + 1) + 20)


def fits(index: DataFrame) -> bool:
    """Whether the kernel engine may broadcast the index: by rows, and by the bytes of its tables and remainders."""
    n, chars = index.agg(F.count("*"), F.sum(F.length("left_rev") + F.length("right_part"))).first()
    left = INDEX_BYTES - 16 * (chars or 0)
    if n > INDEX_ROWS or left < 0:
        return False
    segs = index.select("seg").distinct()
    return any(table_bytes(segs, "seg", shared=shared) <= left for shared in (False, True))


def collected(index: DataFrame, tau: int) -> Index:
    """The index on the driver, after its size was checked."""
    if not fits(index):
        raise MemoryError("the index is too large to broadcast; use the relational engine (search='join', extension='plain')")
    return Index(index.select("seg", "entity_id", "seg_no", "left_rev", "right_part").toArrow(), tau)


def pieces_of(texts: list, halo: int, limit: int = TEXT) -> Iterator[list[tuple[int, int, int, int, str]]]:
    """Groups of (row, first character, own from, own to, text) of about ``limit`` characters."""
    group, n = [], 0
    for i, t in enumerate(texts):
        for core in range(0, len(t or ""), limit):
            lo, hi = max(0, core - halo), min(len(t), core + limit + halo)
            group.append((i, lo, core - lo, min(core + limit, len(t)) - lo, t[lo:hi]))
            n += hi - lo
            if n >= limit:
                yield group
                group, n = [], 0
    if group:
        yield group


def joined_pieces(group: list) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Codes of the pieces one after another with gaps between them; where each begins and ends."""
    parts, begin, end, at = [], [], [], 0
    for *_, t in group:
        c = codes(t)
        parts += [c, np.zeros(1, np.uint32)]
        begin.append(at)
        end.append(at + len(c))
        at += len(c) + 1
    return np.concatenate(parts), np.array(begin), np.array(end)


def _own_hits(index: Index, group: list, search: str):
    text, begin, end = joined_pieces(group)
    at, seg = index.hits(text, search)
    piece = np.searchsorted(begin, at, side="right") - 1
    own = np.array([(g[2], g[3]) for g in group])
    ok = (at - begin[piece] >= own[piece, 0]) & (at - begin[piece] < own[piece, 1])
    return text, begin, end, at[ok], seg[ok], piece[ok]


def search(docs: DataFrame, index: DataFrame, tau: int, method: str = "automaton") -> DataFrame:
    """Hits (doc_id, hit_start, hit_len, seg): every place of a document equal to a segment.

    ``walk`` descends the trie from each position (S1), ``automaton`` follows
    failure links in one pass (S2), ``join`` meets windows with the index (S3).
    """
    if method == "join":
        hits, once = _window_hits(docs, index)
        hits = hits.select("doc_id", "hit_start", F.length("seg").alias("hit_len"), "seg")
        return hits if once else hits.distinct()
    shared = share(docs.sparkSession, collected(index, tau))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        idx = shared_value(shared)
        segs = idx.segs.cast(pa.string())
        for b in batches:
            ids = b.column(0).to_numpy()
            for group in pieces_of(b.column(1).to_pylist(), int(idx.seg_len.max())):
                _, begin, _, at, seg, piece = _own_hits(idx, group, method)
                rows, offset = (np.array([g[k] for g in group]) for k in (0, 1))
                yield pa.RecordBatch.from_arrays([pa.array(ids[rows[piece]]), pa.array((at - begin[piece] + offset[piece] + 1).astype(np.int32)), pa.array(idx.seg_len[seg].astype(np.int32)), segs.take(pa.array(seg))], ["doc_id", "hit_start", "hit_len", "seg"])

    return spread(docs.where("doc_id is not null").select("doc_id", "text")).mapInArrow(run, HITS)


def length_classes(lengths: list[int]) -> dict[int, int]:
    """Class of each segment length: the least length of its class, in which no length is twice as long or longer."""
    out, least = {}, None
    for k in sorted(lengths):
        least = k if least is None or k >= 2 * least else least
        out[k] = least
    return out


def _window_hits(docs: DataFrame, index: DataFrame) -> tuple[DataFrame, bool]:
    """Owned positions where a segment occurs, with their surroundings; whether each comes once for each row of ``docs``.

    Windows as long as the least segment of a length class meet the heads of
    that class's segments by a 64-bit hash.  Where the segments travel, windows
    keep their chunk and nothing is shuffled: a head tells which lengths its
    segments have, and the text of each such length meets the segments itself,
    so rows do not grow with the segments that share a head.  Otherwise rows of
    windows hold no text, and only those that meet get their chunk back, by
    document; there the chunk tells whether the whole segment is there.
    """
    sizes = index.agg(F.collect_set(F.length("seg")).alias("k"), F.max("ent_len").alias("n")).first()
    classes, longest = length_classes(sizes["k"] or []), sizes["n"] or 1
    chunks = chunk_documents(spread(docs), CORE, 2 * longest)
    heads = sorted(set(classes.values()))
    room = F.length("chunk") - F.col("lead")
    at = F.transform(upto(1, F.col("core_len")), lambda i: F.transform(F.filter(F.array(*[F.lit(k) for k in heads]) if heads else F.array().cast("array<int>"), lambda k: k <= room - i + 1), lambda k: F.struct(i.alias("i"), k.alias("head"), F.xxhash64(F.substring(F.col("chunk"), F.col("lead") + i, k)).alias("h"))))
    windows = F.inline(F.flatten(at))
    head = F.coalesce(*[F.when(F.length("seg") == k, F.lit(c)) for k, c in classes.items()]) if classes else F.lit(1)
    segs = index.select("seg").distinct().select("seg", head.alias("head"), F.xxhash64(F.substring(F.col("seg"), F.lit(1), head)).alias("h"))
    here, start = (F.col("lead") + F.col("i")).cast("int"), (F.col("core_start") + F.col("i") - 1).cast("int")
    once = travels(segs)
    if once:
        lengths = segs.groupBy("head", "h").agg(F.collect_set(F.length("seg")).alias("lengths"))
        known = chunks.select("doc_id", "core_start", "lead", "chunk", windows).join(F.broadcast(lengths), ["head", "h"])
        # a text that is cut short by the end of the chunk is shorter than any segment it could equal
        texts = known.select("doc_id", start.alias("hit_start"), "chunk", here.alias("at"), F.explode("lengths").alias("k")).withColumn("seg", F.substring(F.col("chunk"), F.col("at"), F.col("k")))
        found = texts.where(F.length("seg") == F.col("k")).join(F.broadcast(segs.select("seg")), "seg")
        return found.select("doc_id", "hit_start", "seg", "chunk", "at"), once
    met = meet_rows(chunks.select("doc_id", "core_start", windows), segs, ["head", "h"]).select("doc_id", "core_start", "i", "seg")
    found = meet_rows(met, chunks.select("doc_id", "core_start", "lead", "chunk"), ["doc_id", "core_start"])
    return found.where(F.substring(F.col("chunk"), here, F.length("seg")) == F.col("seg")).select("doc_id", start.alias("hit_start"), "seg", "chunk", here.alias("at")), once


def documents_with_hits(docs: DataFrame, index: DataFrame, tau: int, method: str = "automaton") -> DataFrame:
    """Documents that hold a segment at all (S4); no other document can match."""
    return docs.join(search(docs, index, tau, method).select("doc_id").distinct().hint("merge"), "doc_id", "left_semi")


def candidates(hits: DataFrame, index: DataFrame) -> DataFrame:
    """Hits with the entities posted under their segment."""
    return meet(hits, index.select("seg", "entity_id", "seg_no"), "seg").select("doc_id", "hit_start", "hit_len", "seg", "entity_id", "seg_no")


def kernel_matches(docs: DataFrame, index: Index, search: str = "automaton", extension: str = "subtrie", bucketed: bool = True, tighten: bool = True) -> DataFrame:
    """Matches from the kernel engine, each once and with its least distance.

    A document stays in its task, so hits are reconciled there: matches that
    the next piece of a long text may find too wait for it.
    """
    shared = share(docs.sparkSession, index.kept(search, extension))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        idx = shared_value(shared)
        nothing = [np.zeros(0, np.int64)] * 5
        for b in batches:
            ids, texts = b.column(0).to_numpy(), b.column(1).to_pylist()
            held, held_spans = nothing, []
            for group in pieces_of(texts, idx.halo):
                text, begin, end, at, seg, piece = _own_hits(idx, group, search)
                found = [tuple(nothing)]
                for part in idx.batches(seg, extension):
                    p = piece[part]
                    hit, post, start, length, dist, _ = idx.extended(text, at[part], seg[part], at[part] - begin[p], end[p] - at[part] - idx.seg_len[seg[part]], extension, bucketed, tighten)
                    ok = length > 0
                    found.append((p[hit[ok]], idx.entity[post[ok]], start[ok], length[ok], dist[ok].astype(np.int64)))
                p, entity, start, length, dist = (np.concatenate(x) for x in zip(*found))
                rows, offset = (np.array([g[k] for g in group]) for k in (0, 1))
                local = start - begin[p]
                waiting = len(held[0])
                all_ = [np.concatenate(x) for x in zip(held, (rows[p], entity, local + offset[p], length, dist))]
                by = np.lexsort(all_[::-1])
                row, entity, start, length, dist = (x[by] for x in all_)
                new = np.ones(len(row), bool)
                new[1:] = (row[1:] != row[:-1]) | (entity[1:] != entity[:-1]) | (start[1:] != start[:-1]) | (length[1:] != length[:-1])
                row, entity, start, length, dist, by = (x[new] for x in (row, entity, start, length, dist, by))
                where, first = (np.append(np.zeros(waiting, np.int64), x)[by].tolist() for x in (p, local))
                spans = [held_spans[j] if j < waiting else group[i][4][a : a + k] for j, i, a, k in zip(by.tolist(), where, first, length.tolist())]
                # a hit of the next piece reaches back no farther than the halo
                last, lo, _, to, _ = group[-1]
                wait = (row == last) & (start >= lo + to - idx.halo) if lo + to < len(texts[last]) else np.zeros(len(row), bool)
                held, held_spans = [x[wait] for x in (row, entity, start, length, dist)], [spans[j] for j in np.flatnonzero(wait)]
                if wait.any():
                    row, entity, start, length, dist = (x[~wait] for x in (row, entity, start, length, dist))
                    spans = [spans[j] for j in np.flatnonzero(~wait)]
                if len(row):
                    yield pa.RecordBatch.from_arrays([pa.array(ids[row], pa.int64()), pa.array(entity, pa.int64()), pa.array((start + 1).astype(np.int32)), pa.array(length.astype(np.int32)), pa.array(spans, pa.string()), pa.array(dist.astype(np.int32))], [c.split()[0] for c in MATCHES.split(", ")])

    return spread(docs.where("doc_id is not null").select("doc_id", "text")).mapInArrow(run, MATCHES)


def work_counters(docs: DataFrame, index: Index, search: str = "automaton", extension: str = "subtrie", tighten: bool = True) -> DataFrame:
    """Totals of hits, candidates, band arrays, cells, and of what was dropped early (M5)."""
    shared = share(docs.sparkSession, index.kept(search, extension))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        idx, total = shared_value(shared), np.zeros(4, np.int64)
        for b in batches:
            for group in pieces_of(b.column(1).to_pylist(), idx.halo):
                text, begin, end, at, seg, piece = _own_hits(idx, group, search)
                for part in idx.batches(seg, extension):
                    a, s, p = at[part], seg[part], piece[part]
                    *_, work = idx.extended(text, a, s, a - begin[p], end[p] - a - idx.seg_len[s], extension, True, tighten)
                    total += np.array([len(a), work["candidates"], work["arrays"], work["dropped"]])
        yield pa.RecordBatch.from_arrays([pa.array([int(x)]) for x in total], ["hits", "candidates", "arrays", "dropped"])

    rows = spread(docs.select("doc_id", "text")).mapInArrow(run, "hits long, candidates long, arrays long, dropped long")
    sums = rows.agg(*[F.sum(c).alias(c) for c in ("hits", "candidates", "arrays", "dropped")])
    return sums.select("hits", "candidates", "arrays", (F.col("arrays") * (2 * index.tau + 1)).alias("cells"), "dropped")


def extend_right(cands: DataFrame, tau: int) -> DataFrame:
    """Adds ``rights``: (k, d) of the text prefixes after the hit within tau of the right remainder.

    ``cands`` has the text after the hit in ``after`` and the remainder in ``right_part``.
    """
    n = F.length("right_part")
    grown = F.transform(upto(F.greatest(F.lit(0), n - tau), F.least(n + tau, F.length("after"))), lambda k: F.struct(k.alias("k"), within(F.substring(F.col("after"), F.lit(1), k), F.col("right_part"), tau).alias("d")))
    return cands.withColumn("rights", F.filter(grown, lambda x: x["d"] >= 0)).where(F.size("rights") > 0)


def extend_left(cands: DataFrame, tau: int, tighten: bool = True) -> DataFrame:
    """Adds ``lefts`` from the reversed text before the hit (X2), with what the right side left of tau."""
    n = F.length("left_rev")
    bound = tau - F.array_min(F.transform("rights", lambda x: x["d"])) if tighten else F.lit(tau)
    grown = F.transform(upto(F.greatest(F.lit(0), n - tau), F.least(n + tau, F.length("before"))), lambda k: F.struct(k.alias("k"), within(F.substring(F.col("before"), F.lit(1), k), F.col("left_rev"), tau).alias("d")))
    return cands.withColumn("bound", bound).withColumn("lefts", F.filter(grown, lambda x: (x["d"] >= 0) & (x["d"] <= F.col("bound")))).where(F.size("lefts") > 0)


def combine(cands: DataFrame, tau: int, bucketed: bool = True) -> DataFrame:
    """Pairs of both sides whose distances sum to at most tau (X5); unbucketed, all pairs are formed first (X11)."""
    span = lambda x, y: F.struct((F.col("hit_start") - x["k"]).cast("int").alias("start"), (x["k"] + F.length("seg") + y["k"]).cast("int").alias("length"), (x["d"] + y["d"]).cast("int").alias("dist"), F.concat(F.reverse(F.substring(F.col("before"), F.lit(1), x["k"])), F.col("seg"), F.substring(F.col("after"), F.lit(1), y["k"])).alias("span"))
    if bucketed:
        pairs = F.transform("lefts", lambda x: F.transform(F.filter("rights", lambda y: y["d"] <= tau - x["d"]), lambda y: span(x, y)))
    else:
        pairs = F.transform("lefts", lambda x: F.filter(F.transform("rights", lambda y: span(x, y)), lambda p: p["dist"] <= tau))
    return cands.select("doc_id", "entity_id", F.inline(F.flatten(pairs))).where("length > 0")


def relational_matches(docs: DataFrame, index: DataFrame, tau: int, bucketed: bool = True, tighten: bool = True) -> DataFrame:
    """Matches before reconciliation, from the relational engine."""
    hits, _ = _window_hits(docs, index)
    rows = meet(hits, index.select("seg", "entity_id", "left_rev", "right_part"), "seg")
    around = rows.select(
        "doc_id", "hit_start", "seg", "entity_id", "left_rev", "right_part",
        F.reverse(F.when(F.col("at") > 1, F.substring(F.col("chunk"), F.greatest(F.lit(1), F.col("at") - F.length("left_rev") - tau), F.least(F.col("at") - 1, F.length("left_rev") + tau))).otherwise(F.lit(""))).alias("before"),
        F.substring(F.col("chunk"), F.col("at") + F.length("seg"), F.length("right_part") + tau).alias("after"),
    )
    return combine(extend_left(extend_right(around, tau), tau, tighten), tau, bucketed)


def reconciled(matches: DataFrame) -> DataFrame:
    """One row per (document, entity, span) with its least distance, which is the exact one."""
    least = matches.groupBy("doc_id", "entity_id", "start", "length").agg(F.min(F.struct("dist", "span")).alias("m"))
    return least.select("doc_id", "entity_id", "start", "length", "m.span", F.col("m.dist").cast("int").alias("dist"))


def extract_with(docs: DataFrame, index: DataFrame, tau: int, search: str = "automaton", extension: str = "subtrie", bucketed: bool = True, tighten: bool = True) -> DataFrame:
    """All matches for a given index.  ``search='join'`` is the relational engine and extends plainly."""
    if search == "join":
        if extension != "plain":
            raise ValueError("the relational engine extends plainly")
        return reconciled(relational_matches(docs, index, tau, bucketed, tighten))
    return kernel_matches(docs, collected(index, tau), search, extension, bucketed, tighten)
