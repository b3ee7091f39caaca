"""Toxicity by a linear classifier on character n-grams scaled by naive Bayes log-count ratios.

Features are the lower-cased byte 4- and 5-grams present in a text, hashed to
``DIM`` slots.  Each slot has the log ratio of its smoothed document counts in
toxic and other training texts; the ``FEATURES`` slots whose counts tell the
classes apart best are kept, presence is multiplied with the ratio, and
logistic regression is fitted on the products.  The training rows are a
bounded sample of the labelled rows: ``POSITIVE`` toxic and ``NEGATIVE``
others at most (in expectation, by a hash of the id), of ``MAX_BYTES`` bytes
at most each.  Scoring reads whole texts of any length.

Null and empty texts have no features and get the score of the intercept; all
texts get 0.5 and the label 1 when a class has no training row.  Repeated rows
get equal scores; extra columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from dictspan.llm.common import _LOWER, crc_mod, hashed_sample, slabs, table, utf8

DIM = 1 << 18
ORDERS = (4, 5)
FEATURES = 4096
POSITIVE, NEGATIVE, MAX_BYTES = 1500, 3000, 20_000
SLAB = 1 << 18


def features(data: np.ndarray, offsets: np.ndarray, table_: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray]:
    """Distinct (row, slot) pairs of a slab; only slots with a non-zero table entry if one is given."""
    lo, hi = int(offsets[0]), int(offsets[-1])
    part = _LOWER[data[lo:hi]].astype(np.uint32)
    rows, slots = [], []
    bounds = offsets - lo
    for n in ORDERS:
        if len(part) < n:
            continue
        m = len(part) - n + 1
        h = part[:m].copy()
        for j in range(1, n):
            h *= np.uint32(0x01000193)
            h ^= part[j : j + m]
        h *= np.uint32(0x9E3779B1)
        slot = (h >> np.uint32(14)) ^ np.uint32(n)
        at = np.arange(m) if table_ is None else np.flatnonzero(table_[slot])
        r = np.searchsorted(bounds, at, side="right") - 1
        ok = at + n <= bounds[r + 1]
        rows.append(r[ok])
        slots.append(slot[at[ok]])
    if not rows:
        return np.zeros(0, np.int64), np.zeros(0, np.int64)
    both = np.unique(np.concatenate(rows) * DIM + np.concatenate(slots))
    return both // DIM, both % DIM


def fit(texts: list[bytes], labels: np.ndarray) -> tuple[np.ndarray, float] | None:
    """Weights of all slots and the intercept, or None where a class is missing."""
    y = labels.astype(np.float64)
    if not len(y) or y.min() == y.max():
        return None
    counts = np.zeros((2, DIM))
    rows, slots = [], []
    for lo in range(0, len(texts), 64):
        chunk = texts[lo : lo + 64]
        at = np.concatenate([[0], np.cumsum([len(t) for t in chunk])]).astype(np.int64)
        r, s = features(np.frombuffer(b"".join(chunk), np.uint8), at)
        for k in (0, 1):
            counts[k] += np.bincount(s[y[lo + r] == k], minlength=DIM)
        rows.append((lo + r).astype(np.int32))
        slots.append(s.astype(np.int32))
    rows, slots = np.concatenate(rows), np.concatenate(slots)
    n = np.array([(y == 0).sum(), (y == 1).sum()])
    share = (counts + 0.5) / (n + 1)[:, None]
    ratio = np.log(share[1] / share[0])
    gain = np.abs(share[1] - share[0]) / np.sqrt((counts.sum(0) + 1) / n.sum())
    gain[counts.sum(0) < 3] = 0
    kept = np.argsort(-gain, kind="stable")[:FEATURES]
    index = np.full(DIM, -1, np.int32)
    index[kept] = np.arange(len(kept))
    ok = index[slots] >= 0
    rows, cols = rows[ok], index[slots[ok]]
    x = ratio[slots[ok]]
    w, b, m, v, mb, vb = np.zeros(len(kept)), float(np.log(n[1] / n[0])), 0, 0, 0.0, 0.0
    for t in range(1, 151):
        z = np.bincount(rows, x * w[cols], len(y)) + b
        e = (1 / (1 + np.exp(-z.clip(-30, 30))) - y) / len(y)
        g, gb = np.bincount(cols, x * e[rows], len(kept)) + 2e-5 * w, e.sum()
        m, v, mb, vb = 0.9 * m + 0.1 * g, 0.99 * v + 0.01 * g * g, 0.9 * mb + 0.1 * gb, 0.99 * vb + 0.01 * gb * gb
        w -= 0.03 * (m / (1 - 0.9**t)) / (np.sqrt(v / (1 - 0.99**t)) + 1e-9)
        b -= 0.03 * (mb / (1 - 0.9**t)) / (np.sqrt(vb / (1 - 0.99**t)) + 1e-9)
    out = np.zeros(DIM, np.float32)
    out[kept] = ratio[kept] * w
    return out, b


def training_sample(docs: DataFrame, labels: DataFrame) -> tuple[list[bytes], np.ndarray]:
    """A bounded sample of labelled rows (id, text) and (id, label)."""
    known = labels.where("id is not null and label in (0, 1)").groupBy("id").agg(F.max("label").alias("label"))
    counts = {r.label: r.n for r in known.groupBy("label").agg(F.count("*").alias("n")).collect()}
    if len(counts) < 2:
        return [], np.zeros(0)
    rate = F.when(F.col("label") == 1, min(1.0, POSITIVE / counts[1])).otherwise(min(1.0, NEGATIVE / counts[0]))
    chosen = known.where(F.pmod(F.xxhash64("id"), F.lit(1 << 20)) < rate * (1 << 20))
    known = docs.where(F.octet_length("text") <= MAX_BYTES).join(F.broadcast(chosen), "id").select("id", "text", "label")
    # ids may repeat in the documents, so what comes to the driver is bounded once more
    rows = hashed_sample(known, ["id", "text", "label"], 1.0, 2 * (POSITIVE + NEGATIVE)).collect()
    rows.sort(key=lambda r: (r.id, r.text))
    return [r.text.encode() for r in rows], np.array([r.label for r in rows])


def score(docs: DataFrame, model: tuple[np.ndarray, float] | None, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``id, score`` of every row."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            data, at = utf8(b.column(1))
            z = np.zeros(b.num_rows)
            if model is not None:
                z += model[1]
                for lo, hi in slabs(at, SLAB):
                    r, s = features(data, at[lo : hi + 1], model[0])
                    z[lo:hi] += np.bincount(r, model[0][s], hi - lo)
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(1 / (1 + np.exp(-z.clip(-500, 500))))], ["id", "score"])

    return docs.select(F.col(id_col).alias("id"), F.col(text_col).alias("text")).mapInArrow(run, f"id {dict(docs.dtypes)[id_col]}, score double")


def op3_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    held = crc_mod("id", 5) == 0
    labels = table(spark, sf_dir, "labels").select(F.col("doc_id").alias("id"), F.col("toxic").alias("label")).where(~held)
    model = fit(*training_sample(docs.select(F.col("doc_id").alias("id"), "text").where(~held), labels))
    return score(docs, model).select(F.col("id").alias("doc_id"), held.alias("held_out"), "score", (F.col("score") >= 0.5).cast("int").alias("predicted"))
