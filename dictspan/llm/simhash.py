"""SimHash near-duplicates through an inverted index on the bytes of fingerprints.

A 64-bit fingerprint has eight byte positions.  Two fingerprints that differ
in at most three bits agree in at least five positions.  Postings of a single
(position, byte) would each hold a 256th of all fingerprints, so the index is
keyed by four positions at once: 14 sets of four positions are chosen such
that any five positions contain one of them (``COVER``), hence a pair with
five equal positions meets in a posting.  Inside a posting the equal positions
of a pair are tallied, pairs with at least five are kept and their differing
bits counted.  Postings emit a spanning forest of the links, not all pairs.

Null and empty texts, and texts without words, have fingerprint zero and are
linked like any other.  Repeated texts share a fingerprint and enter the
index once.  Rows with a null id take part as texts; they never name a
component unless it has no other rows.  Extra columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from dictspan.llm.common import components, cut, table, trimmed

#: Perfect matchings of four things; two pairs of the same class make a set.
_PAIRS = (((0, 1), (2, 3)), ((0, 2), (1, 3)), ((0, 3), (1, 2)))
COVER = [(0, 1, 2, 3), (4, 5, 6, 7)] + [(*p, *(4 + x for x in q)) for kind in _PAIRS for p in kind for q in kind]
MAX_BITS = 3
#: Postings above this size leave the kernel and are linked by `_hot_links`.
POSTING_LIMIT = 8192
#: Shingles hashed at once, so that a very long text needs little memory.
SHINGLES = 1 << 16


def _mask(positions) -> int:
    m = sum(0xFF << (8 * p) for p in positions)
    return m - (1 << 64) if m >> 63 else m


def fingerprint(text: bytes | None, width: int = 3) -> int:
    """Signed 64-bit fingerprint of one text."""
    from xxhash import xxh64_digest

    words = (text or b"").lower().split()
    if not words:
        return 0
    if len(words) <= width:
        ends, starts, joined = None, None, [b" ".join(words)]
        return int.from_bytes(xxh64_digest(joined[0], 42), "big", signed=True)
    joined = b" ".join(words)
    ends = np.cumsum(np.fromiter(map(len, words), np.int64, len(words)) + 1) - 1
    starts = np.concatenate([[0], ends[:-1] + 1])[: len(words) - width + 1].tolist()
    ends = ends[width - 1 :].tolist()
    counts = np.zeros(64, np.int64)
    for at in range(0, len(starts), SHINGLES):
        raw = b"".join([xxh64_digest(joined[a:b], 42) for a, b in zip(starts[at : at + SHINGLES], ends[at : at + SHINGLES])])
        counts += np.unpackbits(np.frombuffer(raw, np.uint8).reshape(-1, 8), axis=1).sum(0, dtype=np.uint32)
    return int.from_bytes(np.packbits(counts * 2 > len(starts)).tobytes(), "big", signed=True)


def fingerprints(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", width: int = 3) -> DataFrame:
    """(id, fp, key) of every row of ``docs``; the key is a 64-bit hash of the whole text."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            texts = b.column(1).cast(pa.large_binary())
            fps = pa.array((fingerprint(t.as_py(), width) for t in texts), pa.int64())
            yield pa.RecordBatch.from_arrays([b.column(0), fps, b.column(2)], ["id", "fp", "key"])

    return docs.select(F.col(id_col).cast("long").alias("id"), F.col(text_col).alias("text"), text_key(text_col).alias("key")).mapInArrow(lambda batches: trimmed(run(batches)), "id long, fp long, key long")


def text_key(text_col: str = "text"):
    """64-bit hash of a whole text; null and empty texts differ."""
    return F.xxhash64(F.col(text_col), F.col(text_col).isNull())


def _near(a: np.ndarray, b: np.ndarray, max_bits: int) -> np.ndarray:
    """Tally of equal positions first, then the differing bits."""
    x = a ^ b
    t = x | (x >> np.uint64(4))
    t |= t >> np.uint64(2)
    t |= t >> np.uint64(1)
    equal = 8 - np.bitwise_count(t & np.uint64(0x0101010101010101))
    return (equal >= 8 - max_bits) & (np.bitwise_count(x) <= max_bits)


def _forest(fps: np.ndarray, max_bits: int) -> list[tuple[int, int]]:
    """Links that connect what the pairs of one posting connect."""
    rest, out = np.arange(len(fps)), []
    while len(rest) > 1:
        stack, rest = [rest[0]], rest[1:]
        while stack and len(rest):
            i = stack.pop()
            hit = _near(fps[rest], fps[i], max_bits)
            if hit.any():
                found = rest[hit]
                rest = rest[~hit]
                out += [(i, j) for j in found]
                stack += list(found)
    return out


def _postings(limit: int, max_bits: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held = (np.zeros(0, np.int8), np.zeros(0, np.int64), np.zeros(0, np.uint64))
        hot: tuple | None = None

        def packed(kind: int, a, b) -> pa.RecordBatch:
            return pa.RecordBatch.from_arrays([pa.array(np.full(len(a), kind, np.int8)), pa.array(np.asarray(a).view(np.int64)), pa.array(np.asarray(b).view(np.int64))], ["kind", "a", "b"])

        def links(s, k, f):
            cutat = np.flatnonzero((s[1:] != s[:-1]) | (k[1:] != k[:-1])) + 1
            first = np.concatenate([[0], cutat])
            size = np.diff(np.concatenate([first, [len(s)]]))
            a, b = [], []
            for d in range(1, 8):
                at = np.concatenate([first[(size > d + x) & (size <= 8)] + x for x in range(8 - d)]) if len(first) else first
                if not len(at):
                    break
                ok = _near(f[at], f[at + d], max_bits)
                a.append(f[at[ok]])
                b.append(f[at[ok] + d])
            for g in np.flatnonzero(size > 8):
                part = f[first[g] : first[g] + size[g]]
                if pairs := _forest(part, max_bits):
                    i, j = np.array(pairs).T
                    a.append(part[i])
                    b.append(part[j])
            return (np.concatenate(a), np.concatenate(b)) if a else (f[:0], f[:0])

        for batch in batches:
            s, k, f = (batch.column(i).to_numpy() for i in range(3))
            f = f.view(np.uint64)
            if hot is not None:
                n = int(np.argmin(np.append((s == hot[0]) & (k == hot[1]), False)))
                yield packed(1, f[:n], s[:n].astype(np.int64))
                s, k, f = s[n:], k[n:], f[n:]
                if not len(s):
                    continue
                hot = None
            s, k, f = (np.concatenate(x) for x in zip(held, (s, k, f)))
            if not len(s):
                continue
            last = len(s) - int(np.argmin(np.append(((s == s[-1]) & (k == k[-1]))[::-1], False)))
            yield packed(0, *links(s[:last], k[:last], f[:last]))
            held = (s[last:], k[last:], f[last:])
            if len(held[0]) > limit:
                hot = (held[0][0], held[1][0])
                yield packed(1, held[2], held[0].astype(np.int64))
                held = tuple(x[:0] for x in held)
        if len(held[0]):
            yield packed(0, *links(*held))

    return run


def _hot_links(rows: DataFrame, max_bits: int = MAX_BITS) -> DataFrame:
    """Links in postings of any size, in proportion to their rows.

    Fingerprints of a posting must agree in one more position; three positions
    stay free.  Two fingerprints are within three bits there if and only if
    some word is within one bit of the one and two of the other, so each row
    is sent to all words within two bits, and linked with the smallest row
    within one bit of the word.
    """
    balls, ranges = [], []
    for s, positions in enumerate(COVER):
        free = [p for p in range(8) if p not in positions]
        for extra in free:
            bits = [8 * p + i for p in free if p != extra for i in range(8)]
            deltas = [(0, 0)] + [(1, 1 << b) for b in bits] + [(2, 1 << b | 1 << c) for i, b in enumerate(bits) for c in bits[:i]]
            balls += [(s, extra, d, x - (1 << 64) if x >> 63 else x) for d, x in deltas]
            ranges.append((s, extra))
    spark = rows.sparkSession
    steps = spark.createDataFrame(balls, "s long, extra int, d int, delta long")
    words = rows.join(F.broadcast(steps), "s").select("s", "extra", F.col("fp").bitwiseXOR(F.col("delta")).alias("z"), "d", "fp")
    near = words.groupBy("s", "extra", "z").agg(F.min(F.when(F.col("d") <= 1, F.col("fp"))).alias("r")).where("r is not null")
    return words.join(near, ["s", "extra", "z"]).where("fp <> r").select(F.col("fp").alias("a"), F.col("r").alias("b")).distinct()


def near_links(fps: DataFrame, max_bits: int = MAX_BITS, posting_limit: int = POSTING_LIMIT) -> DataFrame:
    """Links (a, b) that connect all fingerprints of column fp within ``max_bits`` (3 at most)."""
    if not 0 <= max_bits <= MAX_BITS:
        raise ValueError("the byte cover holds for at most three differing bits")
    keys = F.explode(F.array(*[F.struct(F.lit(i).cast("byte").alias("s"), F.col("fp").bitwiseAND(F.lit(_mask(c))).alias("key")) for i, c in enumerate(COVER)]))
    index = fps.select("fp", keys.alias("k")).select("k.s", "k.key", "fp").repartition("s", "key").sortWithinPartitions("s", "key")
    found = cut(index.mapInArrow(_postings(posting_limit, max_bits), "kind byte, a long, b long"))
    links = found.where("kind = 0").select("a", "b").distinct()
    hot = found.where("kind = 1")
    if hot.isEmpty():
        return links
    far = _hot_links(hot.select(F.col("a").alias("fp"), F.col("b").alias("s")), max_bits)
    return links.union(far.where(F.bit_count(F.col("a").bitwiseXOR(F.col("b"))) <= max_bits)).distinct()


def near_duplicates(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", max_bits: int = MAX_BITS, posting_limit: int = POSTING_LIMIT) -> DataFrame:
    """(id, key, fp, root, component) of every row: text hash, fingerprint, least fingerprint reachable, smallest id reachable."""
    marks = cut(fingerprints(docs, id_col, text_col))
    distinct = marks.groupBy("fp").agg(F.min("id").alias("low"))
    nodes = components(near_links(distinct.select("fp"), max_bits, posting_limit))
    rooted = distinct.join(nodes, distinct.fp == nodes.node, "left").select("fp", "low", F.coalesce("root", "fp").alias("root"))
    least = rooted.groupBy("root").agg(F.min("low").alias("component"))
    classes = rooted.join(least, "root").select("fp", "root", "component")
    return marks.join(classes, "fp").select("id", "key", "fp", "root", "component")


def one_of_each(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", max_bits: int = MAX_BITS) -> DataFrame:
    """``docs`` with one row of each component, whatever the ids: the smallest (id, text hash), null ids last.

    Rows that share an id are told apart by their texts, and rows that share
    both by their other columns, of which those of the least hash stay.
    """
    names = docs.columns
    marks = cut(near_duplicates(docs, id_col, text_col, max_bits))
    first = marks.groupBy("root").agg(F.min(F.struct(F.col("id").isNull().alias("none"), "id", "key")).alias("m"))
    chosen = first.select(F.col("m.id").alias("stay_id"), F.col("m.key").alias("stay_key"))
    rows = marks.groupBy("id", "key").agg(F.count("*").alias("n_equal"))
    stay = cut(chosen.join(rows, chosen.stay_id.eqNullSafe(rows.id) & (chosen.stay_key == rows.key)).select("stay_id", "stay_key", "n_equal"))
    keyed = docs.select(F.struct(*names).alias("row"), F.col(id_col).cast("long").alias("stay_id"), text_key(text_col).alias("stay_key"))
    kept = keyed.alias("d").join(stay.alias("s"), F.expr("d.stay_key = s.stay_key and d.stay_id <=> s.stay_id")).select("d.row", "d.stay_id", "d.stay_key", "s.n_equal")
    if stay.where("n_equal > 1").isEmpty():
        return kept.select("row.*")
    several = kept.where("n_equal > 1").groupBy("stay_id", "stay_key").agg(F.min_by("row", F.xxhash64(F.to_json("row"))).alias("row"))
    return kept.where("n_equal = 1").select("row").union(several.select("row")).select("row.*")


def op1_simhash_near_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = near_duplicates(table(spark, sf_dir, "documents"))
    return found.select(F.col("id").alias("doc_id"), F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), F.col("component").alias("component_id"))
