"""Embedding near-duplicates by sorted projection passes.

Exact copies are grouped first and count with their multiplicity.  In each pass
the distinct vectors are sorted by the signs of random projections, one after
the other as the bits of one number, and every vector is compared with the
``NEIGHBOURS`` that follow it in the order: first by the bits of a longer
signature that travels with it, which no linked pair misses by less than six
standard deviations, then by the cosine in double precision.  Pairs at the
threshold and the links found before are united across passes.

The number of passes follows the number of vectors: two vectors at the
threshold agree in as many leading bits as tell their neighbourhood apart with
a probability that falls with the size, and enough passes are made that
``RECALL`` of lone pairs are met.  Then rounds of ``ROUND`` passes go on until what
they still unite, carried on at the rate at which it shrinks from round to round,
leaves at most ``SETTLED`` of all unions to come.  Where the vectors crowd so much that this is not reached in ``ROUNDS`` rounds, all
of them are compared exactly instead, so no pair is given up.

Inside the components that the passes united, all pairs are compared, so link
counts do not depend on which pairs were neighbours.  Components of at most
``GROUP`` vectors are dealt to tasks; the vectors of larger ones are compared in
broadcast chunks of bounded size: a chunk is split into blocks around pivots,
and by the triangle inequality of angles a block that lies too far is skipped
and a block that lies near enough is counted whole.

Vectors that are null or zero, hold null or non-finite components, or have a
null id link with nothing; vectors of different lengths do not link either.  An
empty table gives an empty result.  Extra columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from dictspan.functions.share import share, shared_value
from dictspan.llm.common import components, cut, table

LEAST = 0.9
#: Bits of a sort key and of the signature, neighbours that a vector is compared with in one pass.
KEY_BITS, SIGN_BITS, NEIGHBOURS = 63, 256, 64
#: Share of lone pairs at the threshold that the planned passes meet.
RECALL = 0.97
#: Passes of a further round, rounds at most, and the share of unions that may be expected to be left when they end.
ROUND, ROUNDS, SETTLED = 6, 8, 0.01
#: Vectors of a component that one task compares, and vectors of a task.
GROUP, TASK = 4096, 16_384
#: Numbers in the vectors of one broadcast chunk (12 bytes each on an executor).
CHUNK_VALUES = 1 << 22
#: Vectors that meet a chunk at once.
TILE = 2048


def matrices(column: pa.Array) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """(rows, unit vectors in double precision) for each length of vector in a list column."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    sizes = np.diff(column.offsets.to_numpy())
    values, first = column.values.to_numpy(zero_copy_only=False), column.offsets.to_numpy()[:-1]
    for n in np.unique(sizes):
        rows = np.flatnonzero(sizes == n)
        x = values[first[rows][:, None] + np.arange(n)].astype(np.float64)
        yield rows, x / np.linalg.norm(x, axis=1, keepdims=True)


class Chunk:
    """Vectors of one chunk in blocks around pivots, by length."""

    def __init__(self, vectors: pa.Table, least: float):
        self.ids, self.copies = (vectors.column(c).to_numpy() for c in ("id", "copies"))
        self.least, self.angle, self.blocks = least, float(np.arccos(least)), {}
        for rows, x in matrices(vectors.column("vec")):
            pivots = x[np.random.default_rng(len(x)).permutation(len(x))[: int(np.sqrt(len(x)))]]
            near = np.concatenate([(x[lo : lo + TILE] @ pivots.T).argmax(1) for lo in range(0, len(x), TILE)])
            order = np.argsort(near, kind="stable")
            at = np.split(order, np.flatnonzero(np.diff(near[order])) + 1)
            pivots = pivots[[near[k[0]] for k in at]]
            spread = [self.angles(x[k], c[None])[:, 0] for k, c in zip(at, pivots)]
            self.blocks[x.shape[1]] = pivots, [(rows[k], x[k], x[k].astype(np.float32), d.min(), d.max()) for k, d in zip(at, spread)]

    @staticmethod
    def angles(x: np.ndarray, y: np.ndarray) -> np.ndarray:
        return np.arccos(np.clip(x @ y.T, -1, 1))

    def hits(self, x: np.ndarray) -> Iterator[tuple[np.ndarray, np.ndarray, bool]]:
        """(rows of ``x``, places in the chunk, whole): linked pairs, or rows that are linked with all the places."""
        pivots, blocks = self.blocks.get(x.shape[1], (x[:0], []))
        if not blocks:
            return
        away, single, slack = self.angles(x, pivots), x.astype(np.float32), (x.shape[1] + 8) * 2.0**-22
        for j, (rows, y, y32, lo, hi) in enumerate(blocks):
            d = away[:, j]
            whole = d + hi < self.angle - 1e-6
            if whole.any():
                yield np.flatnonzero(whole), rows, True
            some = np.flatnonzero(~whole & (d < hi + self.angle + 1e-6) & (d > lo - self.angle - 1e-6))
            if not len(some):
                continue
            cosine = single[some] @ y32.T
            r, c = np.nonzero(cosine >= self.least - slack)
            doubt = np.flatnonzero(cosine[r, c] < self.least + slack)
            sure = np.ones(len(r), bool)
            for k in range(0, len(doubt), 1 << 16):
                i = doubt[k : k + (1 << 16)]
                sure[i] = np.einsum("ij,ij->i", x[some[r[i]]], y[c[i]]) >= self.least
            if sure.any():
                yield some[r[sure]], rows[c[sure]], False


def _unite(label: np.ndarray, a: np.ndarray, b: np.ndarray) -> None:
    """Gives the places a and b the same label, for each pair; a label is the least place that has it."""
    while len(a):
        x, y = label[a], label[b]
        apart = x != y
        a, b, x, y = a[apart], b[apart], x[apart], y[apart]
        np.minimum.at(label, np.maximum(x, y), np.minimum(x, y))
        while len(a) and (label[label] != label).any():
            label[:] = label[label]


def _met(shared, number: int):
    """Counts (id, n) and connecting links (id, other) of streamed vectors (chunk, id, copies, vec) with a chunk."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        chunk = shared_value(shared)
        label, back = np.arange(len(chunk.ids)), np.zeros(len(chunk.ids), np.int64)
        touched = np.zeros(len(label), bool)

        def out(ids, n, other) -> pa.RecordBatch:
            return pa.RecordBatch.from_arrays([pa.array(x, pa.int64()) for x in (ids, n, other)], ["id", "n", "other"])

        for whole_batch in batches:
            for lo in range(0, whole_batch.num_rows, TILE):
                b = whole_batch.slice(lo, TILE)
                own, ids, copies = (b.column(i).to_numpy() for i in range(3))
                n, one = np.zeros(len(ids), np.int64), np.full(len(ids), -1)
                for at, x in matrices(b.column(3)):
                    later = own[at] != number
                    for r, c, whole in chunk.hits(x):
                        rows = at[r]
                        if whole:
                            n[rows] += chunk.copies[c].sum()
                            back[c] += copies[rows][later[r]].sum()
                            first = np.full(len(rows), c[0])
                            _unite(label, np.full(len(c), c[0]), c)
                        else:
                            n += np.bincount(rows, chunk.copies[c], len(n)).astype(np.int64)
                            back += np.bincount(c, copies[rows] * later[r], len(back)).astype(np.int64)
                            first = c
                        touched[c] = True
                        new = one[rows] < 0
                        one[rows[new]] = first[new]
                        _unite(label, one[rows], first)
                some = np.flatnonzero(one >= 0)
                yield out(ids[some], n[some], chunk.ids[label[one[some]]])
        some = np.flatnonzero(touched & ((back > 0) | (label != np.arange(len(label)))))
        yield out(chunk.ids[some], back[some], chunk.ids[label[some]])

    return run


def met(vectors: DataFrame, least: float = LEAST) -> DataFrame:
    """(id, n, other) of ``vectors`` (id, copies, vec): the n of an id add up to its links and itself; the pairs (id, other) connect what is linked."""
    spark = vectors.sparkSession
    values, count = vectors.agg(F.sum(F.size("vec")), F.count("*")).first()
    chunks = max(1, -(-(values or 0) // CHUNK_VALUES))
    dealt = vectors.select(F.pmod(F.xxhash64("id"), F.lit(chunks)).cast("int").alias("chunk"), "id", "copies", "vec")
    dealt = dealt.coalesce(max(spark.sparkContext.defaultParallelism, count >> 16))
    found = []
    for k in range(chunks):
        shared = share(spark, Chunk(dealt.where(F.col("chunk") == k).select("id", "copies", "vec").toArrow(), least))
        found.append(cut(dealt.where(F.col("chunk") >= k).mapInArrow(_met(shared, k), "id long, n long, other long")))
        shared.destroy()
    return reduce(DataFrame.union, found)


def passes_for(n: int, least: float = LEAST) -> int:
    """Passes that meet ``RECALL`` of lone pairs at the threshold among ``n`` unrelated vectors.

    One bit agrees with probability 1 - angle / pi; as many bits must agree as
    leave ``NEIGHBOURS`` vectors on average.
    """
    bits = max(0.0, float(np.log2(max(1, n) / NEIGHBOURS)))
    met_once = (1 - np.arccos(least) / np.pi) ** bits
    return 1 if met_once > RECALL else int(np.ceil(np.log(1 - RECALL) / np.log1p(-met_once)))


def sign_limit(least: float = LEAST) -> int:
    """Differing bits of the signatures that a linked pair stays under, six standard deviations above the mean."""
    share = float(np.arccos(least)) / np.pi
    return int(np.ceil(SIGN_BITS * share + 6 * np.sqrt(SIGN_BITS * share * (1 - share))))


def _signs(x: np.ndarray, bits: int, seed: tuple[int, ...]) -> np.ndarray:
    """Packed signs of random projections, (rows, bits / 8)."""
    return np.packbits(x @ np.random.default_rng(seed).standard_normal((x.shape[1], bits)) > 0, axis=1)


def keyed(vectors: DataFrame, passes: list[int]) -> DataFrame:
    """(pass, dim, key, id, s0 to s3): each vector once for each pass."""
    names = ["pass", "dim", "key", "id", "s0", "s1", "s2", "s3"]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for lo in range(0, whole.num_rows, TILE):
                b = whole.slice(lo, TILE)
                ids = b.column(0).to_numpy()
                for rows, x in matrices(b.column(1)):
                    sign = _signs(x, SIGN_BITS, (x.shape[1], 0)).view(np.int64)
                    for p in passes:
                        key = (_signs(x, KEY_BITS + 1, (x.shape[1], p)).view(">u8").ravel() >> np.uint64(1)).astype(np.int64)
                        yield pa.RecordBatch.from_arrays([pa.array(np.full(len(rows), v, np.int32)) for v in (p, x.shape[1])] + [pa.array(v) for v in (key, ids[rows], *sign.T.copy())], names)

    return vectors.select("id", "vec").mapInArrow(run, "pass int, dim int, key long, id long, s0 long, s1 long, s2 long, s3 long")


def _neighbours(limit: int):
    """Pairs (a, b) within the window of a sorted stream whose signatures differ in at most ``limit`` bits."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held = None
        for batch in batches:
            new = [batch.column(i).to_numpy() for i in (0, 1, 3)] + [np.stack([batch.column(i).to_numpy().view(np.uint64) for i in range(4, 8)])]
            size = 0 if held is None else len(held[0])
            kind, dim, ids, sign = new if held is None else [np.concatenate(x, axis=-1) for x in zip(held, new)]
            n = len(ids)
            a, b = [np.zeros(0, np.int64)], [np.zeros(0, np.int64)]
            for d in range(1, min(NEIGHBOURS, n - 1) + 1):
                hi = slice(max(size, d), n)
                lo = slice(hi.start - d, n - d)
                bits = np.bitwise_count(sign[:, lo] ^ sign[:, hi]).sum(0, dtype=np.int32)
                near = np.flatnonzero((bits <= limit) & (kind[lo] == kind[hi]) & (dim[lo] == dim[hi]))
                x, y = ids[lo][near], ids[hi][near]
                a.append(np.minimum(x, y))
                b.append(np.maximum(x, y))
            a, b = np.concatenate(a), np.concatenate(b)
            yield pa.RecordBatch.from_arrays([pa.array(a), pa.array(b)], ["a", "b"])
            held = [x[..., -NEIGHBOURS:] for x in (kind, dim, ids, sign)]

    return run


def _linked(least: float):
    """The pairs (a, b) of (a, b, va, vb) whose cosine reaches ``least``."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            ok = np.zeros(b.num_rows, bool)
            for (rows, x), (_, y) in zip(matrices(b.column(2)), matrices(b.column(3))):
                ok[rows] = np.einsum("ij,ij->i", x, y) >= least
            yield b.select([0, 1]).filter(pa.array(ok))

    return run


def linked_by_passes(vectors: DataFrame, passes: list[int], least: float = LEAST) -> DataFrame:
    """Pairs (a, b) of distinct vectors (id, vec) that are neighbours in one of the passes and reach ``least``."""
    ordered = keyed(vectors, passes).repartitionByRange("pass", "dim", "key").sortWithinPartitions("pass", "dim", "key", "id")
    near = ordered.mapInArrow(_neighbours(sign_limit(least)), "a long, b long").distinct()
    side = lambda x: vectors.select(F.col("id").alias(x), F.col("vec").alias(f"v{x}"))
    return near.join(side("a"), "a").join(side("b"), "b").select("a", "b", "va", "vb").mapInArrow(_linked(least), "a long, b long")


def united(vectors: DataFrame, least: float = LEAST) -> tuple[DataFrame | None, int]:
    """(id, root) of the vectors that passes united, and the passes made; None if the rounds do not settle."""
    n = vectors.count()
    first = max(ROUND, passes_for(n, least))
    roots, unions, made, before = None, 0, 0, None
    for number in range(ROUNDS + 1):
        passes = list(range(made + 1, made + 1 + (first if number == 0 else ROUND)))
        made += len(passes)
        links = cut(linked_by_passes(vectors, passes, least))
        if roots is None:
            roots = cut(components(links).select(F.col("node").alias("id"), "root"))
            unions = new = roots.count() - roots.select("root").distinct().count()
            if not new:  # no pair at all is near
                return roots, made
            continue
        # what is still apart: links between different roots
        at = lambda x: roots.select(F.col("id").alias(x), F.col("root").alias(f"r{x}"))
        ends = links.join(at("a"), "a", "left").join(at("b"), "b", "left").select(F.coalesce("ra", "a").alias("a"), F.coalesce("rb", "b").alias("b"))
        apart = cut(ends.where("a <> b").distinct())
        if apart.isEmpty():
            return roots, made
        joint = cut(components(apart).select("node", F.col("root").alias("top")))
        new = joint.count() - joint.select("top").distinct().count()
        unions += new
        fresh = joint.join(roots, joint.node == roots.id, "left_anti").select(F.col("node").alias("id"), F.col("top").alias("root"))
        roots = cut(roots.join(joint, roots.root == joint.node, "left").select("id", F.coalesce("top", "root").alias("root")).union(fresh))
        shrinks = 0.9 if before is None else min(0.95, new / max(before, 1))
        before = new
        if new * shrinks / (1 - shrinks) <= SETTLED * unions:
            return roots, made
    return None, made


def _within(least: float):
    """Links of each vector inside its component, for the components of one task."""

    def run(table_: pa.Table) -> pa.Table:
        table_ = table_.sort_by([("root", "ascending"), ("id", "ascending")]).combine_chunks()
        roots, ids, copies = (table_.column(c).to_numpy() for c in ("root", "id", "copies"))
        links = np.zeros(len(ids), np.int64)
        for rows, x in matrices(table_.column("vec")):
            cuts = np.flatnonzero(np.diff(roots[rows])) + 1
            first, size = np.concatenate([[0], cuts]), np.diff(np.concatenate([[0], cuts, [len(rows)]]))
            for m in np.unique(size):
                groups = first[size == m]
                step = max(1, (1 << 22) // int(m * m))
                for lo in range(0, len(groups), step):
                    at = groups[lo : lo + step, None] + np.arange(m)
                    y = x[at]
                    cosine = y @ y.transpose(0, 2, 1)
                    near = cosine >= least
                    g, i, j = np.nonzero(np.abs(cosine - least) < 1e-9)
                    near[g, i, j] = np.einsum("ij,ij->i", y[g, i], y[g, j]) >= least
                    near[:, np.arange(m), np.arange(m)] = False
                    links[rows[at]] = (near * copies[rows[at]][:, None, :]).sum(2)
        return pa.table({"id": pa.array(ids), "links": pa.array(links)})

    return run


def near_vectors(frame: DataFrame, id_col: str = "vec_id", vec_col: str = "embedding", least: float = LEAST, exact: bool = False) -> DataFrame:
    """``id, n_links, component, kept`` of every row of ``frame``; ``exact`` compares all pairs at once."""
    rows = frame.select(F.col(id_col).cast("long").alias("id"), F.col(vec_col).alias("vec"))
    finite = F.forall("vec", lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) != float("inf"))) & F.exists("vec", lambda x: x != 0)
    good = F.coalesce(F.col("id").isNotNull() & (F.size("vec") > 0) & finite, F.lit(False))
    unique = cut(rows.where(good).groupBy("vec").agg(F.min("id").alias("id"), F.count("*").alias("copies")))
    roots = None if exact else united(unique, least)[0]
    if roots is None:
        pairs = met(unique, least)
        counts = pairs.groupBy("id").agg((F.sum("n") - 1).alias("links"))
        nodes = components(pairs.where("id != other").withColumnsRenamed({"id": "a", "other": "b"}))
    else:
        sizes = roots.groupBy("root").agg(F.count("*").alias("size"))
        large = sizes.where(F.col("size") > GROUP).select("root")
        member = cut(roots.join(sizes, "root").join(unique, "id").select("root", "size", "id", "copies", "vec"))
        small = member.where(F.col("size") <= GROUP).drop("size")
        tasks = max(1, -(-small.count() // TASK))
        inside = small.groupBy(F.pmod(F.xxhash64("root"), F.lit(tasks)).alias("task")).applyInArrow(_within(least), "id long, links long")
        nodes = roots.withColumnRenamed("id", "node")
        if not large.isEmpty():
            pairs = met(member.where(F.col("size") > GROUP).select("id", "copies", "vec"), least)
            # met counts a vector with its own copies
            own = pairs.groupBy("id").agg(F.sum("n").alias("links")).join(unique.select("id", "copies"), "id").select("id", (F.col("links") - F.col("copies")).alias("links"))
            inside = inside.union(own)
            nodes = components(pairs.where("id != other").select(F.col("id").alias("a"), F.col("other").alias("b")).union(roots.select(F.col("id").alias("a"), F.col("root").alias("b"))))
        counts = unique.join(inside, "id", "left").select("id", (F.coalesce("links", F.lit(0)) + F.col("copies") - 1).alias("links"))
    marks = unique.join(counts, "id").join(nodes, F.col("id") == F.col("node"), "left")
    marked = marks.select(F.col("vec").alias("v"), F.coalesce("root", "id").alias("component"), F.col("links").alias("n_links"))
    linked = rows.where(good).join(marked, F.col("vec") == F.col("v")).select("id", F.col("n_links").cast("long").alias("n_links"), "component")
    alone = rows.where(~good).select("id", F.lit(0).cast("long").alias("n_links"), F.col("id").alias("component"))
    return linked.union(alone).withColumn("kept", F.col("id").eqNullSafe(F.col("component")))


def op4_embedding_near_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = near_vectors(table(spark, sf_dir, "embeddings"))
    return found.select(F.col("id").alias("vec_id"), "n_links", F.col("component").alias("component_id"), "kept")
