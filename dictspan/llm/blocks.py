"""Blocks of documents that exchange compact arrays with hash shards.

Documents are dealt by a hash of id, text and input partition to blocks of about
``BLOCK_BYTES`` of text, so rows without ids, of one id, or equal ones are spread.  A block sends each shard one array of sorted hashes instead of one
row per word, and gets one array back in the same order, so that nothing needs
to name a document on the way.  All steps belong to one plan that uses the
exchange of the documents again.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from dictspan.llm.common import slabs, text_bytes, tidy, utf8, words_of

BLOCK_BYTES = 12 << 20
#: Entries that a shard should hold; a shard's arrays must fit in a worker.
SHARD_ENTRIES = 3 << 20
LARGEST = np.int64(2**63 - 1)


def tidied(run, *args):
    """``run(*args)`` between two calls of `tidy`."""
    tidy()
    try:
        return run(*args)
    finally:
        tidy()


def _packer(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """One compressed payload for each block that a batch has documents of."""
    codec = pa.Codec("zstd", 3)
    for b in batches:
        blk = b.column(3).to_numpy()
        order = np.argsort(blk, kind="stable")
        b, blk = b.take(pa.array(order)), blk[order]
        data, at = utf8(b.column(1))
        ids = b.column(0).fill_null(int(LARGEST)).to_numpy()
        null = b.column(0).is_null().to_numpy(zero_copy_only=False).astype(np.uint8)
        held = b.column(2).fill_null(False).to_numpy(zero_copy_only=False).astype(np.uint8)
        edges = np.concatenate([[0], np.flatnonzero(np.diff(blk)) + 1, [len(blk)]]) if len(blk) else [0]
        rows = {"blk": [], "n": [], "size": [], "payload": []}
        for lo, hi in zip(edges[:-1], edges[1:]):
            raw = b"".join([ids[lo:hi].tobytes(), np.diff(at[lo : hi + 1]).tobytes(), null[lo:hi].tobytes(), held[lo:hi].tobytes(), data[at[lo] : at[hi]].tobytes()])
            for name, x in zip(rows, (int(blk[lo]), int(hi - lo), len(raw), codec.compress(raw, asbytes=True))):
                rows[name].append(x)
        yield pa.RecordBatch.from_arrays([pa.array(x, t) for x, t in zip(rows.values(), (pa.int32(), pa.int64(), pa.int64(), pa.binary()))], list(rows))


def unpacked(packed: pa.Table) -> pa.Table:
    """Documents (id, text, held, blk) of a block's payloads."""
    codec, ids, sizes, null, held, texts = pa.Codec("zstd", 3), [], [], [], [], []
    for n, size, payload in zip(packed.column("n").to_pylist(), packed.column("size").to_pylist(), packed.column("payload")):
        raw = codec.decompress(payload.as_buffer(), decompressed_size=size)
        for out, dtype, count, at in ((ids, np.int64, n, 0), (sizes, np.int64, n, 8 * n), (null, np.uint8, n, 16 * n), (held, np.uint8, n, 17 * n), (texts, np.uint8, size - 18 * n, 18 * n)):
            out.append(np.frombuffer(raw, dtype, count, at))
    ids, sizes, null, held = (np.concatenate(x) if x else np.zeros(0, np.int64) for x in (ids, sizes, null, held))
    data = np.concatenate(texts) if texts else np.zeros(0, np.uint8)
    del texts
    offsets = np.concatenate([[0], np.cumsum(sizes)]).astype(np.int64)
    text = pa.LargeBinaryArray.from_buffers(pa.large_binary(), len(ids), [None, pa.py_buffer(offsets), pa.py_buffer(data)])
    blk = packed.column("blk")[0].as_py() if packed.num_rows else 0
    return pa.table({"id": pa.array(ids, pa.int64(), mask=null.astype(bool)), "text": text, "held": pa.array(held.astype(bool)), "blk": pa.array(np.full(len(ids), blk, np.int32))})


def dealt(docs: DataFrame, id_col: str, text_col: str, held=None, block_bytes: int | None = None) -> tuple[DataFrame, int, int]:
    """Payloads of documents in one exchange by block; number of blocks; bytes of text.

    A payload holds the documents of one block that one batch had, compressed,
    which makes the exchange about half as large as rows of text would be.
    """
    total = text_bytes(docs, text_col)
    n = max(1, -(-total // (block_bytes or BLOCK_BYTES)))
    frame = docs.select(F.col(id_col).cast("long").alias("id"), F.col(text_col).alias("text"), (F.lit(False) if held is None else held).alias("held"), F.pmod(F.xxhash64(F.col(id_col), F.col(text_col), F.spark_partition_id()), F.lit(n)).cast("int").alias("blk"))
    return frame.mapInArrow(_packer, "blk int, n long, size long, payload binary").repartition("blk"), n, total


def block_words(table: pa.Table, lower: bool, variant: int = 0) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(hash of each word, row of each word, words of each row) of a block, slab by slab."""
    data, at = utf8(table.column("text"))
    hashes, rows = [np.zeros(0, np.uint64)], [np.zeros(0, np.int32)]
    for lo, hi in slabs(at):
        _, _, h, r = words_of(data, at[lo : hi + 1], lower, variant)
        hashes.append(h)
        rows.append((r + lo).astype(np.int32))
    rows = np.concatenate(rows)
    return np.concatenate(hashes), rows, np.bincount(rows, minlength=table.num_rows)


def ids_of(table: pa.Table) -> np.ndarray:
    """Ids of a block's rows; null counts as larger than all."""
    return table.column("id").combine_chunks().fill_null(int(LARGEST)).to_numpy(zero_copy_only=False).astype(np.int64)


def shard_edges(keys: np.ndarray, bits: int, shards: int) -> np.ndarray:
    """Where each shard begins in sorted keys of ``bits`` bits (n+1 places)."""
    edges = np.array([(s << bits) // shards for s in range(1, shards)], dtype=np.uint64)
    return np.concatenate([[0], np.searchsorted(keys, edges), [len(keys)]])


def narrow(keys: np.ndarray, bits: int) -> bytes:
    """Keys in as few byte planes as ``bits`` needs; the planes of sorted keys compress well."""
    raw = np.ascontiguousarray(keys).view(np.uint8).reshape(-1, 8)
    return np.ascontiguousarray(raw[:, : -(-bits // 8)].T).tobytes()


def widened(data: bytes, bits: int) -> np.ndarray:
    planes = np.frombuffer(data, np.uint8).reshape(-(-bits // 8), -1)
    out = np.zeros((planes.shape[1], 8), np.uint8)
    out[:, : planes.shape[0]] = planes.T
    return out.view(np.uint64).ravel()
