"""Language identification by a bidirectional gated recurrent network over bytes.

Every byte of a text is labelled: texts are cut into windows of ``WINDOW``
bytes, one recurrent layer reads them forward and one backward, and a softmax
gives each position's language.  A document's score is the mean of its
positions' probabilities.  One more class, ``foreign``, stands for text in none
of the languages; it is learned from invented windows of other scripts, random
letters and codes, is never a prediction, and tells how much of a text is none
of the learned languages.  The network is trained in numpy by backpropagation
through time on a bounded sample: about ``SAMPLE`` windows (never more than
twice as many), dealt evenly to the languages, at hashed places of hashed
documents.

Texts that are null or have no letter give ``und`` with score 0; so does every
text when there is nothing to learn from.  Repeated rows get equal results,
ties go to the first language in order of code points, extra columns are
ignored.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from dictspan.llm.common import crc_mod, hashed_sample, on_executor, slabs, table, trimmed, utf8

WINDOW = 64
#: Hidden units of each direction.
HIDDEN = 8
#: Bound of the training sample, in windows of WINDOW bytes.
SAMPLE = 4096
STEPS, BATCH, RATE = 220, 192, 0.02
#: Windows labelled at once; the arrays of a step stay in cache.
COLUMNS = 2048
UNKNOWN = "und"


def _sig(x):
    return np.tanh(x * np.float32(0.5)) * np.float32(0.5) + np.float32(0.5)


def initial(labels: int, hidden: int, seed: int) -> dict[str, np.ndarray]:
    rng = np.random.default_rng(seed)
    p = {}
    for d in "fb":
        p[f"x{d}"] = rng.normal(0, 0.3, (3 * hidden, 256))
        p[f"u{d}"] = rng.normal(0, 0.3, (3 * hidden, hidden))
        p[f"c{d}"] = np.zeros((hidden, 1))
    p["o"] = rng.normal(0, 0.3, (labels, 2 * hidden))
    p["ob"] = np.zeros((labels, 1))
    return {k: v.astype(np.float32) for k, v in p.items()}


def _direction(p: dict, d: str, codes: np.ndarray, keep: list | None = None) -> np.ndarray:
    """Hidden states (steps, hidden, columns); rows of the gates: update, reset, candidate."""
    steps, n = codes.shape
    x, u, c = p[f"x{d}"], p[f"u{d}"], p[f"c{d}"]
    k = u.shape[1]
    h = np.zeros((k, n), np.float32)
    out = np.empty((steps, k, n), np.float32)
    for t in range(steps) if d == "f" else range(steps - 1, -1, -1):
        g = x.take(codes[t], axis=1, mode="clip")
        a = u @ h
        zr = g[: 2 * k]
        zr += a[: 2 * k]
        zr *= np.float32(0.5)
        np.tanh(zr, out=zr)
        zr *= np.float32(0.5)
        zr += np.float32(0.5)
        m = a[2 * k :] + c
        q = np.tanh(g[2 * k :] + zr[k:] * m)
        if keep is not None:
            keep.append((t, h, zr, m, q))
        h = q + zr[:k] * (h - q)
        out[t] = h
    return out


def _softmax(z: np.ndarray) -> np.ndarray:
    z = np.exp(z - z.max(-2, keepdims=True))
    return z / z.sum(-2, keepdims=True)


def position_probabilities(p: dict, codes: np.ndarray) -> np.ndarray:
    """(steps, labels, columns) for a matrix of bytes (steps, columns)."""
    k = p["uf"].shape[1]
    z = np.matmul(p["o"][:, :k], _direction(p, "f", codes)) + np.matmul(p["o"][:, k:], _direction(p, "b", codes))
    return _softmax(z + p["ob"])


def gradients(p: dict, codes: np.ndarray, weight: np.ndarray, label: np.ndarray) -> tuple[float, dict]:
    """Mean cross entropy of all positions, and its gradient by backpropagation through time."""
    k, (steps, n) = p["uf"].shape[1], codes.shape
    tapes = {d: [] for d in "fb"}
    hs = {d: _direction(p, d, codes, tapes[d]) for d in "fb"}
    both = np.concatenate([hs["f"], hs["b"]], axis=1)
    probs = _softmax(np.matmul(p["o"], both) + p["ob"])
    total = max(float(weight.sum()), 1.0)
    picked = probs[np.arange(steps)[:, None], label[None, :], np.arange(n)[None, :]]
    loss = float(-(np.log(picked + 1e-12) * weight).sum() / total)
    dz = probs.copy()
    dz[np.arange(steps)[:, None], label[None, :], np.arange(n)[None, :]] -= 1
    dz *= (weight / total)[:, None, :]
    g = {"o": np.einsum("tln,thn->lh", dz, both, optimize=True), "ob": dz.sum((0, 2))[:, None]}
    dboth = np.matmul(p["o"].T, dz)
    for d, lo in (("f", 0), ("b", k)):
        gx, gu, gc = np.zeros_like(p[f"x{d}"]), np.zeros_like(p[f"u{d}"]), np.zeros_like(p[f"c{d}"])
        u, dh = p[f"u{d}"], np.zeros((k, n), np.float32)
        for t, h, zr, m, q in reversed(tapes[d]):
            dh = dh + dboth[t, lo : lo + k]
            z, r = zr[:k], zr[k:]
            dq = dh * (1 - z) * (1 - q * q)
            da = np.concatenate([dh * (h - q) * z * (1 - z), dq * m * r * (1 - r), dq * r])
            dg = np.concatenate([da[: 2 * k], dq])
            np.add.at(gx.T, codes[t], dg.T)
            gu += da @ h.T
            gc += da[2 * k :].sum(1, keepdims=True)
            dh = dh * z + u.T @ da
        g |= {f"x{d}": gx, f"u{d}": gu, f"c{d}": gc}
    return loss, g


def train(windows: list[bytes], labels: list[int], n_labels: int, hidden: int = HIDDEN, steps: int = STEPS, seed: int = 7) -> dict:
    """Adam on batches of windows; deterministic for a given list."""
    codes = np.zeros((WINDOW, len(windows)), np.intp)
    weight = np.zeros((WINDOW, len(windows)), np.float32)
    for i, w in enumerate(windows):
        codes[: len(w), i] = np.frombuffer(w, np.uint8)
        weight[: len(w), i] = 1
    y, rng = np.array(labels), np.random.default_rng(seed)
    p = initial(n_labels, hidden, seed)
    m = {k: np.zeros_like(v) for k, v in p.items()}
    v = {k: np.zeros_like(x) for k, x in p.items()}
    half = WINDOW // 2
    for step in range(1, steps + 1):
        at = rng.integers(0, len(windows), BATCH)
        lo = int(rng.integers(0, 2)) * half  # half windows: shorter tapes, the same rows
        _, g = gradients(p, codes[lo : lo + half, at], weight[lo : lo + half, at], y[at])
        for k in p:
            m[k] += 0.1 * (g[k] - m[k])
            v[k] += 0.01 * (g[k] * g[k] - v[k])
            p[k] -= (RATE * (1 - step / (steps + 1)) * (m[k] / (1 - 0.9**step)) / (np.sqrt(v[k] / (1 - 0.99**step)) + 1e-6)).astype(np.float32)
    return p


def labelled_windows(docs: DataFrame, sample: int = SAMPLE) -> tuple[list[str], list[bytes], list[int]]:
    """A bounded sample: per language, windows at hashed places of hashed documents."""
    known = docs.where("label is not null and text is not null")
    counts = sorted((r.label, r.n) for r in known.groupBy("label").agg(F.count("*").alias("n")).collect())
    if not counts:
        return [], [], []
    share = max(1, sample // len(counts))
    rates = F.broadcast(docs.sparkSession.createDataFrame([(k, min(1.0, share / n)) for k, n in counts], "label string, rate double"))
    place = (F.pmod(F.xxhash64("id", "text", F.lit(1)), F.greatest(F.length("text") - WINDOW, F.lit(1))) + 1).cast("int")
    chosen = hashed_sample(known.join(rates, "label"), ["id", "text", "label"], F.col("rate"), 2 * sample)
    rows = chosen.select("id", "label", F.substring(F.col("text"), place, F.lit(WINDOW)).alias("w")).collect()
    rows.sort(key=lambda r: (r.id is None, r.id or 0, r.label, r.w))
    names = [k for k, _ in counts]
    rows = [r for r in rows if r.w]
    return names, [r.w.encode()[:WINDOW] for r in rows], [names.index(r.label) for r in rows]


def foreign_windows(n: int, seed: int) -> list[bytes]:
    """Windows in none of the languages: scripts by their code ranges, random letters, codes and signs."""
    rng, out = np.random.default_rng(seed), []
    scripts = [(0x3B1, 0x3CA), (0x430, 0x450), (0x5D0, 0x5EB), (0x627, 0x64B), (0x905, 0x93A), (0xE01, 0xE2F), (0x3041, 0x3097), (0x4E00, 0x9F00), (0xAC00, 0xD7A4), (0x10D0, 0x10F1), (0x561, 0x587)]
    letters, signs = np.array(list("abcdefghijklmnopqrstuvwxyz")), np.array(list("0123456789abcdef{}[]()<>;:=+-*/_#$%&|^~"))
    for i in range(n):
        if i % 4 < 2:
            lo, hi = scripts[int(rng.integers(len(scripts)))]
            word = lambda: "".join(map(chr, rng.integers(lo, hi, rng.integers(1, 9))))
        else:
            pool = letters if i % 4 == 2 else signs
            word = lambda: "".join(rng.choice(pool, rng.integers(2, 12)))
        out.append(" ".join(word() for _ in range(14)).encode()[:WINDOW])
    return out


def pooled(p: dict, data: np.ndarray, offsets: np.ndarray) -> np.ndarray:
    """Mean probabilities (rows, labels) over all bytes of each text of a slab."""
    size = np.diff(offsets)
    per = -(-size // WINDOW)
    row = np.repeat(np.arange(len(size)), per)
    start = offsets[:-1][row] + WINDOW * (np.arange(len(row)) - np.repeat(np.cumsum(per) - per, per))
    length = np.minimum(WINDOW, offsets[1:][row] - start)
    out = np.zeros((len(size), p["ob"].shape[0]))
    steps = np.arange(WINDOW)[:, None]
    for lo in range(0, len(row), COLUMNS):
        s, n, r = start[lo : lo + COLUMNS], length[lo : lo + COLUMNS], row[lo : lo + COLUMNS]
        live = steps < n
        codes = data[np.minimum(s + steps, len(data) - 1)]
        codes[~live] = 0
        probs = position_probabilities(p, codes.astype(np.intp))
        sums = np.einsum("tln,tn->ln", probs, live.astype(np.float32), optimize=True).astype(np.float64)
        for k in range(out.shape[1]):
            out[:, k] += np.bincount(r, sums[k], len(size))
    return out / np.maximum(size, 1)[:, None]


def identify(docs: DataFrame, learn_from: DataFrame, id_col: str = "doc_id", text_col: str = "text", label_col: str = "lang", keep: tuple[str, ...] = ()) -> DataFrame:
    """``id, language, score, foreign`` of every row of ``docs``; ``keep`` names columns to carry, as kept_<name>."""
    names, windows, labels = labelled_windows(learn_from.select(F.col(id_col).alias("id"), F.col(text_col).alias("text"), F.col(label_col).cast("string").alias("label")))
    p = on_executor(docs.sparkSession, lambda: train(windows + foreign_windows(len(windows) // 4, 11), labels + [len(names)] * (len(windows) // 4), len(names) + 1)) if windows else None

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            data, at = utf8(b.column(1))
            letters = b.column(2).to_numpy(zero_copy_only=False).astype(bool)
            lang, score, foreign = [], np.zeros(b.num_rows), np.zeros(b.num_rows)
            for lo, hi in slabs(at):
                if p is None:
                    lang += [UNKNOWN] * (hi - lo)
                    continue
                means = pooled(p, data, at[lo : hi + 1])
                best = means[:, :-1].argmax(1)
                foreign[lo:hi] = means[:, -1].clip(0, 1)
                score[lo:hi] = means[np.arange(hi - lo), best].clip(0, 1)
                lang += [names[k] for k in best]
            lang = [x if ok else UNKNOWN for x, ok in zip(lang, letters)]
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(lang, pa.string()), pa.array(np.where(letters, score, 0.0)), pa.array(np.where(letters, foreign, 1.0)), *(b.column(3 + i) for i in range(len(keep)))], names_out)

    kinds = dict(docs.dtypes)
    names_out = ["id", "language", "score", "foreign", *(f"kept_{c}" for c in keep)]
    types = [kinds[id_col], "string", "double", "double", *(kinds[c] for c in keep)]
    letter = F.coalesce(F.col(text_col).rlike("\\p{L}"), F.lit(False))
    rows = docs.select(F.col(id_col).alias("id"), F.col(text_col).alias("text"), letter.alias("letters"), *(F.col(c).alias(f"kept_{c}") for c in keep))
    return rows.mapInArrow(lambda batches: trimmed(run(batches)), ", ".join(f"`{n}` {t}" for n, t in zip(names_out, types)))


def op9_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    held = crc_mod("doc_id", 4) == 2
    found = identify(docs, docs.where(~held))
    return found.select(F.col("id").alias("doc_id"), (crc_mod("id", 4) == 2).alias("held_out"), F.col("language").alias("lang_pred"), "score")
