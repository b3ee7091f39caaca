"""Removal of word windows that earlier documents hold, by level-wise doubling.

Levels have window lengths that at most double, up to the window asked for
(7 and 13 words by default).  At each level but the last a short fingerprint
of every candidate window is sent to its shard, which tells the block which
of them occur elsewhere; fingerprints that collide only let a candidate live.
A window of the next length is a candidate only where its first and its last
part both repeat.  At the last level two independent 64-bit hashes and the
smallest id of the block are sent, and the smallest id of all documents comes
back; windows count as equal where all 128 bits are.  Levels end early for
blocks without candidates, and a shard answers only blocks that sent something,
so there are never more messages than candidates.

Words covered by a window that also starts in a document with a smaller id are
removed.  Windows never cross documents and are judged on the input.  Null,
empty and short texts have no window.  Rows with the same id do not remove
each other's words; a null id counts as larger than all.  Extra columns are
ignored.
"""

from __future__ import annotations

import hashlib
import math
from itertools import compress

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from dictspan.llm.blocks import SHARD_ENTRIES, block_words, dealt, ids_of, narrow, shard_edges, tidied, unpacked, widened
from dictspan.llm.common import joined_hash, table

WINDOW, LEVELS = 13, 2
_SENT = "shard int, blk int, n long, keys binary, ids binary"
_BACK = "blk int, level int, shard int, flags binary, ids binary"


def lengths(window: int, levels: int) -> list[int]:
    """Window lengths of the levels; each at most twice the one before."""
    return [-(-window // 2**k) for k in reversed(range(levels))]


def _windows(h: np.ndarray, rows: np.ndarray, n: int, variant: int = 0) -> tuple[np.ndarray, np.ndarray]:
    """Hash of the n-word window at every word, and where one exists."""
    full, ok = np.zeros(len(h), np.uint64), np.zeros(len(h), bool)
    if len(h) >= n:
        m = len(h) - n + 1
        full[:m] = joined_hash(h, n, variant)
        ok[:m] = rows[:m] == rows[n - 1 :]
    return full, ok


def ranked(keys: np.ndarray, check: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Order of hash pairs, and where a new pair begins in it."""
    by = np.lexsort((check, keys))
    new = np.ones(len(by), bool)
    new[1:] = (keys[by][1:] != keys[by][:-1]) | (check[by][1:] != check[by][:-1])
    return by, new


class Levels:
    """The block side: candidates of each level from the answers to those before."""

    def __init__(self, window: int, levels: int, bits: int, shards: int):
        self.steps, self.bits, self.shards = lengths(window, levels), bits, shards

    def _answers(self, answers: pa.Table, level: int) -> list[tuple[bytes, bytes]]:
        rows = [r for r in zip(answers.column("level").to_pylist(), answers.column("shard").to_pylist(), answers.column("flags").to_pylist(), answers.column("ids").to_pylist()) if r[0] == level]
        return {s: (f, i) for _, s, f, i in rows}

    def candidates(self, h: np.ndarray, rows: np.ndarray, answers: pa.Table | None, level: int) -> tuple[np.ndarray, np.ndarray]:
        """Hashes of the windows of ``level``, and which of them are candidates."""
        full, live = _windows(h, rows, self.steps[0])
        for k in range(level):
            keys, back, count = self.keys(full, live)
            repeated = count > 1
            got = self._answers(answers, k)
            edges = shard_edges(keys, self.bits, self.shards)
            for s, (flags, _) in got.items():
                n = edges[s + 1] - edges[s]
                repeated[edges[s] : edges[s + 1]] |= np.unpackbits(np.frombuffer(flags, np.uint8), count=n).astype(bool)
            rep = np.zeros(len(h), bool)
            rep[np.flatnonzero(live)] = repeated[back]
            shift = self.steps[k + 1] - self.steps[k]
            full, ok = _windows(h, rows, self.steps[k + 1])
            live = ok & rep
            live[: len(h) - shift] &= rep[shift:]
            live[len(h) - shift :] = False
        return full, live

    def keys(self, full: np.ndarray, live: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        return np.unique(full[live] >> np.uint64(64 - self.bits), return_inverse=True, return_counts=True)

    def lows(self, full: np.ndarray, live: np.ndarray, block: pa.Table, rows: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
        """Distinct hash pairs of the last level, the block's smallest id of each, and each window's place."""
        at, ids = np.flatnonzero(live), ids_of(block)
        check = _windows(block_words(block, lower=False, variant=1)[0], rows, self.steps[-1], 1)[0][at] if len(at) else full[:0]
        by, new = ranked(full[at], check)
        place = np.cumsum(new) - 1
        low = np.minimum.reduceat(ids[rows[at[by]]], np.flatnonzero(new)) if len(at) else np.zeros(0, np.int64)
        back = np.empty(len(at), np.int64)
        back[by] = place
        return full[at][by][new], check[by][new], low, back

    def send(self, packed: pa.Table, answers: pa.Table | None, level: int) -> pa.Table:
        block = unpacked(packed)
        h, rows, _ = block_words(block, lower=False)
        full, live = self.candidates(h, rows, answers, level)
        last = level == len(self.steps) - 1
        if last:
            keys, check, low, _ = self.lows(full, live, block, rows)
            bits = 64
        else:
            keys, bits = np.unique(full[live] >> np.uint64(64 - self.bits)), self.bits
        edges = shard_edges(keys, bits, self.shards)
        blk = block.column("blk")[0].as_py()
        used = [s for s in range(self.shards) if edges[s] < edges[s + 1]]
        parts = [slice(edges[s], edges[s + 1]) for s in used]
        return pa.table({"shard": pa.array(used, pa.int32()), "blk": pa.array([blk] * len(used), pa.int32()), "n": pa.array([p.stop - p.start for p in parts], pa.int64()), "keys": pa.array([narrow(keys[p], bits) + (narrow(check[p], 64) if last else b"") for p in parts], pa.binary()), "ids": pa.array([low[p].tobytes() if last else b"" for p in parts], pa.binary())})

    def answer(self, sent: pa.Table, level: int) -> pa.Table:
        """The shard side: which keys other blocks have too, and their smallest id at the last level."""
        last = level == len(self.steps) - 1
        sizes = sent.column("n").to_pylist()
        raw = sent.column("keys").to_pylist()
        keys = np.concatenate([widened(k[: 8 * n] if last else k, 64 if last else self.bits) for k, n in zip(raw, sizes)])
        cuts = np.cumsum(sizes)
        flags, ids = np.zeros(len(keys), bool), [b""] * len(raw)
        if last:
            order, new = ranked(keys, np.concatenate([widened(k[8 * n :], 64) for k, n in zip(raw, sizes)]))
            own = np.concatenate([np.frombuffer(x, np.int64) for x in sent.column("ids").to_pylist()])
            least = np.empty_like(own)
            least[order] = np.minimum.reduceat(own[order], np.flatnonzero(new))[np.cumsum(new) - 1]
            flags = least < own
            ids = [x[f].tobytes() for x, f in zip(np.split(least, cuts[:-1]), np.split(flags, cuts[:-1]))]
        else:
            order = np.argsort(keys, kind="stable")
            same = np.zeros(len(keys) + 1, bool)
            same[1:-1] = keys[order][1:] == keys[order][:-1]
            flags[order] = same[:-1] | same[1:]
        bits = [np.packbits(f).tobytes() for f in np.split(flags, cuts[:-1])]
        n = len(raw)
        return pa.table({"blk": sent.column("blk").cast(pa.int32()), "level": pa.array([level] * n, pa.int32()), "shard": sent.column("shard").cast(pa.int32()), "flags": pa.array(bits, pa.binary()), "ids": pa.array(ids, pa.binary())})

    def covered(self, block: pa.Table, answers: pa.Table | None) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """(row of each word, whether it is removed, words of each row)."""
        h, rows, counts = block_words(block, lower=False)
        last = len(self.steps) - 1
        full, live = self.candidates(h, rows, answers, last)
        ids = ids_of(block)
        keys, _, low, back = self.lows(full, live, block, rows)
        edges = shard_edges(keys, 64, self.shards)
        for s, (flags, values) in self._answers(answers, last).items():
            part = low[edges[s] : edges[s + 1]]
            part[np.unpackbits(np.frombuffer(flags, np.uint8), count=len(part)).astype(bool)] = np.frombuffer(values, np.int64)
        at = np.flatnonzero(live)
        at = at[low[back] < ids[rows[at]]]
        edge = np.bincount(at, minlength=len(h) + 1) - np.bincount(at + self.steps[-1], minlength=len(h) + 1)[: len(h) + 1]
        return rows, np.cumsum(edge[: len(h)]) > 0, counts


def _steps(side: Levels, level: int):
    return (lambda packed: tidied(side.send, packed, None, level)), (lambda key, packed, got: tidied(side.send, packed, got, level)), (lambda sent: tidied(side.answer, sent, level))


def repeated_words(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", window: int = WINDOW, levels: int = LEVELS, text: bool = False) -> DataFrame:
    """``id, n_words, n_removed, kept_sha256`` of every row; with ``text`` also the words kept, joined by a space."""
    blocks, _, total = dealt(docs, id_col, text_col)
    words = max(1, total // 6)
    side = Levels(window, levels, min(64, max(24, math.ceil(math.log2(words)) + 8)), max(1, -(-words // SHARD_ENTRIES)))
    answers = None
    for level in range(levels):
        first, later, answer = _steps(side, level)
        sent = blocks.groupBy("blk").applyInArrow(first, _SENT) if answers is None else blocks.groupBy("blk").cogroup(answers.groupBy("blk")).applyInArrow(later, _SENT)
        back = sent.groupBy("shard").applyInArrow(answer, _BACK)
        answers = back if answers is None else answers.union(back)

    def finish(key, packed, got):
        block = unpacked(packed)
        names = ["id", "n_words", "n_removed", "kept_sha256", *(["kept"] if text else [])]
        if not block.num_rows:
            return pa.table({k: pa.array([], t) for k, t in zip(names, (pa.int64(), pa.int64(), pa.int64(), pa.string(), pa.string()))})
        rows, gone, counts = side.covered(block, got)
        ends = np.cumsum(counts)
        removed = np.bincount(rows[gone], minlength=block.num_rows)
        out = []
        for i, t in enumerate(block.column("text").cast(pa.large_binary()).to_pylist()):
            kept = (t or b"").split()
            if removed[i]:
                kept = compress(kept, (~gone[ends[i] - counts[i] : ends[i]]).tolist())
            out.append(b" ".join(kept))
        cols = [block.column("id").cast(pa.int64()), pa.array(counts.astype(np.int64)), pa.array(removed.astype(np.int64)), pa.array([hashlib.sha256(k).hexdigest() for k in out], pa.string())]
        return pa.table([*cols, *([pa.array([k.decode() for k in out], pa.string())] if text else [])], names)

    schema = "id long, n_words long, n_removed long, kept_sha256 string" + (", kept string" if text else "")
    return blocks.groupBy("blk").cogroup(answers.groupBy("blk")).applyInArrow(finish, schema)


def op7_substring_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return repeated_words(table(spark, sf_dir, "documents")).withColumnRenamed("id", "doc_id")
