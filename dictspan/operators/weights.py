"""Segment weights: how often a string occurs in the documents."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from dictspan.functions.kernels import SegmentAutomaton
from dictspan.functions.share import share, shared_value
from dictspan.functions.text import upto
from dictspan.operators.extract import joined_pieces, pieces_of, table_bytes
from dictspan.sources.tables import chunk_documents, meet, spread

#: Bytes of the dictionary trie that may travel to the executors.
TRIE_BUDGET = 256 << 20


def _grams(docs: DataFrame, longest: int) -> DataFrame:
    """Every substring of at most ``longest`` characters, from short chunks, one row per occurrence."""
    chunks = chunk_documents(spread(docs), 256, longest)
    room = F.length("chunk") - F.col("lead")
    subs = F.transform(upto(1, F.col("core_len")), lambda i: F.transform(upto(1, F.least(F.lit(longest), room - i + 1)), lambda k: F.substring(F.col("chunk"), F.col("lead") + i, k)))
    return chunks.select("doc_id", F.explode(F.flatten(subs)).alias("gram"))


def weights_all_suffixes(docs: DataFrame) -> DataFrame:
    """Occurrences of every substring of the documents (W1); quadratic, for small inputs."""
    n = F.length("text")
    subs = F.transform(upto(1, n), lambda i: F.transform(upto(1, n - i + 1), lambda k: F.substring(F.col("text"), i, k)))
    return docs.select(F.explode(F.flatten(subs)).alias("gram")).groupBy("gram").agg(F.count("*").alias("weight"))


def weights_capped(docs: DataFrame, longest: int) -> DataFrame:
    """Occurrences of substrings of at most ``longest`` characters."""
    return _grams(docs, longest).groupBy("gram").agg(F.count("*").alias("weight"))


def dictionary_grams(entities: DataFrame, longest: int) -> DataFrame:
    """Distinct substrings of the entities that can be pieces."""
    n = F.length("entity")
    subs = F.transform(upto(1, n), lambda i: F.transform(upto(1, F.least(F.lit(longest), n - i + 1)), lambda k: F.substring(F.col("entity"), i, k)))
    return entities.select(F.explode(F.array_distinct(F.flatten(subs))).alias("gram")).distinct()


def longest_piece(entities: DataFrame, tau: int) -> int:
    """Length of the longest possible piece: the longest entity less tau."""
    return max(1, (entities.agg(F.max(F.length("entity"))).first()[0] or 0) - tau)


def suffix_trie(entities: DataFrame, longest: int) -> SegmentAutomaton:
    """Trie of all dictionary substrings, from the maximal ones; bounded by `TRIE_BUDGET`.

    The trie is built from the distinct capped suffixes of the entities, whose
    number is checked before they come to the driver.
    """
    n = F.length("entity")
    tails = entities.select(F.explode(F.transform(upto(1, n), lambda i: F.substring(F.col("entity"), i, F.lit(longest)))).alias("s")).distinct()
    size = table_bytes(tails, "s", tables=1)
    if size > TRIE_BUDGET:
        raise MemoryError(f"the dictionary trie may need {size} bytes; use strategy='join'")
    trie = SegmentAutomaton.build(sorted(r.s for r in tails.toLocalIterator()))
    trie.delta = None  # suffix pointers and children are all that the counting follows
    return trie


def _spelled(trie: SegmentAutomaton, node: np.ndarray) -> list[str]:
    """Strings of trie nodes, read upwards for all nodes at once."""
    symbol = np.zeros(len(trie.parent), np.int64)
    p, c = np.nonzero(trie.child >= 0)
    symbol[trie.child[p, c]] = c
    depth = trie.depth[node]
    out = np.zeros((len(node), int(depth.max()) if len(node) else 0), np.uint32)
    at, here = node.copy(), depth.copy()
    while (live := np.flatnonzero(here > 0)).size:
        here[live] -= 1
        out[live, here[live]] = trie.alphabet[symbol[at[live]] - 1] - 1
        at[live] = trie.parent[at[live]]
    return [row[:d].tobytes().decode("utf-32-le", "surrogatepass") for row, d in zip(out, depth.tolist())]


def _groups(texts: list, halo: int) -> Iterator[tuple[list, np.ndarray, np.ndarray, np.ndarray]]:
    """Texts in groups: (pieces, codes, where each piece begins, which positions are its own)."""
    for group in pieces_of(texts, halo):
        text, begin, _ = joined_pieces(group)
        own = np.zeros(len(text), bool)
        for at, (_, _, lo, hi, _) in zip(begin.tolist(), group):
            own[at + lo : at + hi] = True
        yield group, text, begin, own


def weights_shared(docs: DataFrame, entities: DataFrame, tau: int, strategy: str = "automaton") -> DataFrame:
    """Occurrences of strings that are in the dictionary and in the documents.

    ``join`` meets document grams with dictionary grams.  ``walk`` descends a
    trie of the dictionary from every position anew and counts the nodes on the
    way.  ``automaton`` follows suffix pointers from one position to the next,
    counts only deepest nodes, and adds them to their prefixes once at the end.
    """
    longest = longest_piece(entities, tau)
    if strategy == "join":
        wanted = dictionary_grams(entities, longest)
        return meet(_grams(docs, longest), wanted, "gram").groupBy("gram").agg(F.count("*").alias("weight"))
    if strategy not in ("walk", "automaton"):
        raise ValueError(f"unknown strategy {strategy}")
    shared = share(docs.sparkSession, suffix_trie(entities, longest))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        trie, total = shared_value(shared), None
        total = np.zeros(len(trie.parent), np.int64)
        for b in batches:
            for _, text, _, own in _groups(b.column(0).to_pylist(), longest):

                def visit(start, node, own=own):
                    np.add(total, np.bincount(node[own[start]], minlength=len(total)), out=total)

                if strategy == "walk":
                    trie.walk(text, visit)
                else:
                    visit(np.arange(len(text)), trie.deepest(text)[0])
        if strategy == "automaton":
            total = trie.with_prefixes(total)
        total[0] = 0
        node = np.flatnonzero(total)
        for lo in range(0, len(node), 10_000):
            part = node[lo : lo + 10_000]
            yield pa.RecordBatch.from_arrays([pa.array(_spelled(trie, part), pa.string()), pa.array(total[part])], ["gram", "n"])

    counts = spread(docs.select("text")).mapInArrow(run, "gram string, n long")
    return counts.groupBy("gram").agg(F.sum("n").alias("weight"))


def deepest_matches(docs: DataFrame, entities: DataFrame, tau: int) -> DataFrame:
    """(doc_id, start, depth): the longest dictionary substring that begins at each position."""
    longest = longest_piece(entities, tau)
    shared = share(docs.sparkSession, suffix_trie(entities, longest))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        trie = shared_value(shared)
        for b in batches:
            ids = b.column(0).to_numpy()
            for group, text, begin, own in _groups(b.column(1).to_pylist(), longest):
                depth = trie.depth[trie.deepest(text)[0]]
                start = np.flatnonzero((depth > 0) & own)
                piece = np.searchsorted(begin, start, side="right") - 1
                rows, offset = (np.array([g[k] for g in group]) for k in (0, 1))
                yield pa.RecordBatch.from_arrays([pa.array(ids[rows[piece]], pa.int64()), pa.array((start - begin[piece] + offset[piece] + 1).astype(np.int32)), pa.array(depth[start])], ["doc_id", "start", "depth"])

    return spread(docs.where("doc_id is not null").select("doc_id", "text")).mapInArrow(run, "doc_id long, start int, depth int")


def counting_steps(docs: DataFrame, entities: DataFrame, tau: int) -> DataFrame:
    """Steps through the dictionary trie to count weights: restarting at every position, and by suffix pointers."""
    longest = longest_piece(entities, tau)
    shared = share(docs.sparkSession, suffix_trie(entities, longest))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        trie, restart, pointers = shared_value(shared), [0], 0
        for b in batches:
            for _, text, _, _ in _groups(b.column(0).to_pylist(), longest):

                def visit(start, node):
                    restart[0] += len(start)

                trie.walk(text, visit)
                restart[0] += len(text)  # the step that ends each walk
                pointers += trie.deepest(text)[1]
        yield pa.RecordBatch.from_arrays([pa.array([restart[0]], pa.int64()), pa.array([pointers], pa.int64())], ["restart", "pointers"])

    rows = spread(docs.select("text")).mapInArrow(run, "restart long, pointers long")
    return rows.agg(F.sum("restart").alias("restart_steps"), F.sum("pointers").alias("pointer_steps"))


def weights_sampled(docs: DataFrame, entities: DataFrame, tau: int, one_in: int, strategy: str = "automaton") -> DataFrame:
    """Weights from every ``one_in``-th document by a hash of the id, scaled up.

    Any split is correct; the sample only changes its cost.
    """
    part = docs.where(F.pmod(F.xxhash64("doc_id"), F.lit(one_in)) == 0)
    return weights_shared(part, entities, tau, strategy).select("gram", (F.col("weight") * one_in).alias("weight"))
