"""Shared parts of the corpus operators: tables, lineage cuts, text kernels, components."""

from __future__ import annotations

import ctypes
import pickle
import tempfile
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

#: Bytes of text that a numpy kernel works on at once; one longer text makes a slab of its own.
SLAB_BYTES = 1 << 20


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_folder(spark: SparkSession) -> str:
    """The session's checkpoint folder, which all executors share.

    It is the one that ``spark.checkpoint.dir`` names; only where none is set
    and everything runs in one JVM is a temporary folder taken.
    """
    sc = spark.sparkContext
    if sc.getCheckpointDir() is None:
        named = spark.conf.get("spark.checkpoint.dir", None)
        if not named and not sc.master.startswith("local"):
            raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
        sc.setCheckpointDir(named or tempfile.mkdtemp(prefix="checkpoints-"))
    return sc.getCheckpointDir()


def cut(df: DataFrame) -> DataFrame:
    """Write ``df`` to the shared folder and read it from there."""
    shared_folder(df.sparkSession)
    return df.checkpoint()


def crc_mod(column: str, n: int):
    """crc32 of the id's decimal text, modulo ``n``; null ids count as the empty text."""
    return F.crc32(F.coalesce(F.col(column).cast("string"), F.lit("")).cast("binary")) % n


def tidy() -> None:
    """Give freed arrays back to the system, so that reused workers stay at the size of one block."""
    try:
        libc = ctypes.CDLL("libc.so.6")
        libc.mallopt(-3, 1 << 20)  # larger arrays are mapped, and unmapped when freed
        libc.malloc_trim(0)
    except (OSError, AttributeError):  # another C library
        pass
    pa.default_memory_pool().release_unused()


def trimmed(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """The same batches; freed memory goes back to the system before, after every few, and at the end."""
    tidy()
    for k, b in enumerate(batches):
        yield b
        if k % 8 == 7:
            tidy()
    tidy()


def on_executor(spark: SparkSession, f):
    """Result of ``f()``, run in a task: training keeps the driver free, uses one core and is run again if its executor is lost.

    The result must be of plain types and arrays, as executors need no copy of this package.
    """

    def run(batches):
        for _ in batches:
            pass
        tidy()
        result = pickle.dumps(f())
        tidy()
        yield pa.RecordBatch.from_arrays([pa.array([result], pa.binary())], ["result"])

    return pickle.loads(spark.range(0, 1, 1, 1).mapInArrow(run, "result binary").first()[0])


def hashed_sample(frame: DataFrame, by: list[str], rate, limit: int) -> DataFrame:
    """At most ``limit`` rows of a sample at about ``rate`` (a number or a column): those of the least hashes of ``by``.

    ``by`` should hold the text as well as the id, so that rows without an id
    or with one id in common are sampled like any others.  Rows equal in ``by``
    count once, and the limit holds whatever the rows are.
    """
    hashed = frame.withColumn("_hash", F.xxhash64(*by))
    some = hashed.where(F.pmod("_hash", F.lit(1 << 20)) < rate * (1 << 20)).dropDuplicates(["_hash"])
    return some.orderBy("_hash").limit(limit).drop("_hash")


def text_bytes(frame: DataFrame, column: str = "text") -> int:
    """Bytes of all texts, from one pruned scan."""
    return frame.agg(F.sum(F.octet_length(column))).first()[0] or 0


def utf8(column: pa.Array | pa.ChunkedArray) -> tuple[np.ndarray, np.ndarray]:
    """Bytes of all texts and n+1 offsets into them; null counts as the empty text."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
        if isinstance(column, pa.ChunkedArray):
            column = pa.concat_arrays(column.chunks) if column.num_chunks else pa.array([], pa.string())
    column = column.cast(pa.large_binary()).fill_null(b"")
    _, offsets, data = column.buffers()
    at = np.frombuffer(offsets, np.int64)[column.offset : column.offset + len(column) + 1] if offsets else np.zeros(1, np.int64)
    return (np.frombuffer(data, np.uint8) if data is not None and data.size else np.zeros(0, np.uint8)), at


def slabs(offsets: np.ndarray, limit: int = SLAB_BYTES) -> Iterator[tuple[int, int]]:
    """Row ranges of at most ``limit`` bytes, or of one row."""
    first, n = 0, len(offsets) - 1
    while first < n:
        last = max(first + 1, int(np.searchsorted(offsets, offsets[first] + limit, side="right")) - 1)
        yield first, min(last, n)
        first = min(last, n)


#: Random 64-bit constants of the hashes below, in two independent variants; any odd numbers with mixed bits do.
_ODD = np.uint64(0x9E3779B97F4A7C15)
_BASE = (0xD6E8FEB86659FD93, 0xA0761D6478BD642F)
_BYTE = tuple(np.random.default_rng(seed).integers(1, 2**63, 256, dtype=np.uint64) for seed in (20250101, 20250102))
_POWERS: dict[tuple[int, int], np.ndarray] = {}


def powers(n: int, variant: int = 0, sign: int = 1) -> np.ndarray:
    """The base to the powers 0 to n-1 (or to their negatives), modulo 2**64; the table doubles as longer texts come."""
    have = _POWERS.get((variant, sign), np.ones(1, np.uint64))
    while len(have) < n:
        have = np.concatenate([have, have * np.uint64(pow(_BASE[variant], sign * len(have), 2**64))])
        _POWERS[variant, sign] = have
    return have[:n]


def mixed(h: np.ndarray) -> np.ndarray:
    """Finaliser: every input bit moves every output bit."""
    h = h ^ (h >> np.uint64(33))
    h = h * np.uint64(0xFF51AFD7ED558CCD)
    h = h ^ (h >> np.uint64(33))
    h = h * np.uint64(0xC4CEB9FE1A85EC53)
    return h ^ (h >> np.uint64(33))


_SPACE = np.zeros(256, bool)
_SPACE[[0x20, *range(0x09, 0x0E)]] = True
_LOWER = np.arange(256, dtype=np.uint8)
_LOWER[65:91] += 32


def words_of(data: np.ndarray, offsets: np.ndarray, lower: bool, variant: int = 0) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Words of a slab of texts: start and end byte, 64-bit hash, and row of each."""
    lo, hi = int(offsets[0]), int(offsets[-1])
    part = data[lo:hi]
    if not len(part):
        return (np.zeros(0, np.int64),) * 2 + (np.zeros(0, np.uint64), np.zeros(0, np.int64))
    inside = ~_SPACE[part]
    bounds = offsets[1:-1] - lo
    bounds = bounds[(bounds > 0) & (bounds < len(part))]
    first, last = inside.copy(), inside.copy()
    first[1:] &= ~inside[:-1]
    first[bounds] = inside[bounds]
    last[:-1] &= ~inside[1:]
    last[bounds - 1] = inside[bounds - 1]
    starts, ends = np.flatnonzero(first), np.flatnonzero(last) + 1
    if not len(starts):
        return (np.zeros(0, np.int64),) * 2 + (np.zeros(0, np.uint64), np.zeros(0, np.int64))
    # sums of bytes times powers of their place; a word's part is moved to place 0
    value = _BYTE[variant][_LOWER[part] if lower else part]
    value *= powers(len(part), variant)
    upto = np.cumsum(value, out=value)
    h = upto[ends - 1]
    h[1:] -= upto[starts[1:] - 1]
    if starts[0]:
        h[0] -= upto[starts[0] - 1]
    h *= powers(len(part), variant, -1)[starts]
    h = mixed(h + (ends - starts).astype(np.uint64) * _ODD)
    rows = np.repeat(np.arange(len(offsets) - 1), np.diff(np.searchsorted(starts, offsets - lo)))
    return starts + lo, ends + lo, h, rows


def ranked_unique(x: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Sorted distinct values and the rank of each value; by hashing, for values that repeat much."""
    found = pa.array(x).dictionary_encode()
    keys = found.dictionary.to_numpy()
    order = np.argsort(keys)
    rank = np.empty(len(keys), np.int32)
    rank[order] = np.arange(len(keys), dtype=np.int32)
    return keys[order], rank[found.indices.to_numpy()]


def joined_hash(h: np.ndarray, n: int, variant: int = 0) -> np.ndarray:
    """Hash of each run of ``n`` neighbouring word hashes, by doubling."""
    if len(h) < n:
        return np.zeros(0, np.uint64)
    done, out, size, step = 0, None, 1, h
    while True:
        if n & size:
            piece = step[done : done + len(h) - n + 1]
            out = piece.copy() if out is None else out * np.uint64(pow(_BASE[variant], size, 2**64)) + piece
            done += size
        if size * 2 > n:
            return mixed(out)
        step = step[:-size] * np.uint64(pow(_BASE[variant], size, 2**64)) + step[size:]
        size *= 2


def components(links: DataFrame, a: str = "a", b: str = "b") -> DataFrame:
    """(node, root) for every node of a link table; the root is the smallest node reachable.

    Alternating star steps: every neighbour larger than a node is hung to the
    node's smallest neighbour, then every smaller one.  All steps are partial
    aggregates and equi-joins, whose skewed keys AQE can split; the links are
    written to the checkpoint folder after each round.  Self links only make a
    node known.
    """
    both = links.select(F.least(a, b).alias("lo"), F.greatest(a, b).alias("hi")).distinct()
    alone = both.where("lo = hi").select(F.col("lo").alias("node"))
    edges = cut(both.where("lo < hi"))
    nodes = edges.select(F.col("lo").alias("node")).union(edges.select(F.col("hi").alias("node"))).union(alone).distinct()
    state = None
    while True:
        sym = edges.select(F.col("lo").alias("u"), F.col("hi").alias("v")).union(edges.select(F.col("hi").alias("u"), F.col("lo").alias("v")))
        low = sym.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("u", "m").alias("m"))
        large = sym.join(low, "u").where("v > u").select(F.col("v").alias("hi"), F.col("m").alias("lo")).where("lo < hi").distinct()
        # every row of `large` has its smaller end first, so each node's smaller neighbours are its lo values
        least = large.groupBy("hi").agg(F.min("lo").alias("m"))
        small = large.join(least, "hi").select(F.explode(F.array(F.struct(F.col("m").alias("lo"), F.col("hi").alias("hi")), F.struct(F.least("m", "lo").alias("lo"), F.greatest("m", "lo").alias("hi")))).alias("e")).select("e.lo", "e.hi").where("lo < hi").distinct()
        edges = cut(small)
        now = edges.agg(F.count("*"), F.sum(F.xxhash64("lo", "hi").cast("decimal(38,0)"))).first()
        if now == state:
            break
        state = now
    roots = edges.groupBy("hi").agg(F.min("lo").alias("root"))
    return nodes.join(roots, nodes.node == roots.hi, "left").select("node", F.coalesce("root", "node").alias("root"))
