"""Benchmark decontamination by counting shared character q-grams in diagonal bands.

Benchmark items are cut into overlapping windows of ``WINDOW`` characters (a
shorter item is one window).  A window of w characters and a text region
within e edits of it share at least w - q + 1 - q*e q-grams, whose positions
lie in a band of e + 1 neighbouring diagonals.  Texts are scanned once: hashed
q-grams that occur in some window are counted by (window, band), bands overlap
by half, bands that reach the bound are verified by banded alignment with free
ends in the text.  Besides, each run of ``SHORT`` characters of an item is looked
up as a whole, so every exact quote of that length or more is found, wherever it
starts; each such run that is found counts as a window without edits.  Letters A-Z are folded and each run of white space counts as
one space; positions stay those of the text.

The items travel to the executors in chunks of at most ``CHUNK`` q-grams, each
of which scans the texts once, so no broadcast grows with the benchmark.
Items with fewer than ``MIN_ITEM`` characters are reported where they are quoted
whole, without edits and not inside a longer word.  Items without characters
other than white space are never reported.  Null and empty texts have no hits.  Items with equal text
are each reported.  Longer texts than ``PIECE`` are scanned in pieces that
overlap by more than a window.  Repeated rows of ``docs`` that share an id are
reported once.  Extra columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from dictspan.llm.common import table, trimmed

Q = 12
WINDOW, STRIDE = 96, 48
SHORT = 48
#: Edits allowed per character of a window, within what the q-gram bound can filter.
RATE = 0.053
MIN_ITEM = 40
#: q-grams of one broadcast chunk of the benchmark (some 40 bytes each).
CHUNK = 400_000
#: q-grams of the windows per character of an item, at most.
PER_CHARACTER = 3
PIECE = 1 << 18
#: Postings that are counted at once.
POSTINGS = 1 << 21
_BITS = 22
_BASE = 0xD6E8FEB86659FD93
_FOLD = np.arange(0x3001, dtype=np.uint32)
_FOLD[65:91] += 32
_FOLD[[*range(9, 14), 0x85, 0xA0, 0x1680, *range(0x2000, 0x200B), 0x2028, 0x2029, 0x202F, 0x205F, 0x3000]] = 32
_FOLD[0] = 1  # zero separates texts


def folded(text: str) -> np.ndarray:
    """Code points of a text, folded one by one."""
    a = np.frombuffer(text.encode("utf-32-le", "surrogatepass"), np.uint32)
    return _FOLD[a] if not len(a) or a.max() < len(_FOLD) else np.where(a < len(_FOLD), _FOLD[np.minimum(a, len(_FOLD) - 1)], a)


def squeezed(a: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Folded code points with one space for each run, and the place of each."""
    at = np.ones(len(a), bool)
    at[1:] = (a[1:] != 32) | (a[:-1] != 32)
    at = np.flatnonzero(at)
    return a[at], at


def in_word(a: np.ndarray) -> np.ndarray:
    """Whether each code point is a letter or a digit."""
    kinds, back = np.unique(a, return_inverse=True)
    return np.array([chr(c).isalnum() for c in kinds], bool)[back]


def grams(a: np.ndarray, q: int = Q) -> np.ndarray:
    """64-bit hash of every q-gram."""
    n = len(a) - q + 1
    if n <= 0:
        return np.zeros(0, np.uint64)
    step, size, out, done = a.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15), 1, None, 0
    while True:
        if q & size:
            part = step[done : done + n]
            out = part.copy() if out is None else out * np.uint64(pow(_BASE, size, 2**64)) + part
            done += size
        if size * 2 > q:
            return out ^ (out >> np.uint64(29))
        step = step[:-size] * np.uint64(pow(_BASE, size, 2**64)) + step[size:]
        size *= 2


class Windows:
    """Index of the windows of a chunk of benchmark items."""

    def __init__(self, items: list[tuple[int, str]], rate: float = RATE, q: int = Q):
        self.q, codes, hashes, wins, offs = q, [], [], [], []
        runs, texts, letters, owners = [], [], 0, []
        self.item, self.start, self.length, self.edits, self.least, self.whole, known = [], [], [], [], [], {}, {}
        for item, text in items:
            a = squeezed(folded(text))[0]
            a = a[int(len(a) > 0 and a[0] == 32) : len(a) - int(len(a) > 1 and a[-1] == 32)]
            m = len(a)
            if m < MIN_ITEM:
                if m:
                    self.whole.setdefault(min(m, q), {}).setdefault(int(grams(a, min(m, q))[0]), []).append((item, a))
                continue
            starts = [0] if m <= WINDOW else sorted({*range(0, m - WINDOW, STRIDE), m - WINDOW})
            run, s = np.unique(grams(a, SHORT), return_index=True)
            runs.append((run, np.full(len(s), item), s, s + letters))
            texts.append(a)
            letters += m
            h = grams(a, q)
            for s in starts:
                w = min(WINDOW, m)
                e = min(int(rate * w), (w - q) // q)
                k = w - q + 1
                n = known.setdefault(a[s : s + w].tobytes(), len(self.length))
                owners.append(n)
                self.item.append(item)
                self.start.append(s)
                if n < len(self.length):
                    continue
                hashes.append(h[s : s + k])
                wins.append(np.full(k, n, np.int64))
                offs.append(np.arange(k))
                codes.append(np.pad(a[s : s + w], (0, WINDOW - w)))
                self.length.append(w)
                self.edits.append(e)
                self.least.append(max(1, k - q * e))
        self.codes = np.array(codes, np.uint32).reshape(-1, WINDOW)
        self.item, self.start, self.length, self.edits, self.least = (np.array(x, np.int64) for x in (self.item, self.start, self.length, self.edits, self.least))
        # a window of the index stands for all places of the items with its text
        self.owner = np.argsort(np.array(owners, np.int64), kind="stable")
        self.owner_first = np.searchsorted(np.array(owners, np.int64)[self.owner], np.arange(len(self.length) + 1))
        self.most = int(self.edits.max()) if len(self.edits) else 0
        h = np.concatenate(hashes) if hashes else np.zeros(0, np.uint64)
        order = np.argsort(h, kind="stable")
        self.keys, self.first, self.count = np.unique(h[order], return_index=True, return_counts=True)
        self.win = np.concatenate(wins)[order] if wins else np.zeros(0, np.int64)
        self.off = np.concatenate(offs)[order] if offs else np.zeros(0, np.int64)
        self.letters = np.concatenate(texts) if texts else np.zeros(0, np.uint32)
        run, *of = (np.concatenate(x) for x in zip(*runs)) if runs else (np.zeros(0, np.uint64),) + (np.zeros(0, np.int64),) * 3
        by = np.argsort(run, kind="stable")
        self.run, self.run_item, self.run_start, self.run_at = run[by], *(x[by] for x in of)
        self.run_seen = np.zeros(1 << _BITS, bool)
        self.run_seen[run >> np.uint64(64 - _BITS)] = True
        self.seen = np.zeros(1 << _BITS, bool)
        self.seen[self.keys >> np.uint64(64 - _BITS)] = True

    def regions(self, a: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(window, first diagonal of the band) of the bands that reach the count."""
        none = np.zeros(0, np.int64)
        h = grams(a, self.q)
        at = np.flatnonzero(self.seen[h >> np.uint64(64 - _BITS)])
        if not len(at) or not len(self.keys):
            return none, none
        k = np.searchsorted(self.keys, h[at])
        k[k == len(self.keys)] = 0
        ok = self.keys[k] == h[at]
        at, k = at[ok], k[ok]
        if not len(at):
            return none, none
        n = self.count[k]
        keys, counts = np.zeros(0, np.int64), np.zeros(0, np.int64)
        # hits in slices of bounded postings, so that a gram repeated in text and window costs no more memory
        cuts = np.searchsorted(np.cumsum(n), np.arange(POSTINGS, int(n.sum()), POSTINGS))
        for part in np.split(np.arange(len(at)), np.unique(cuts)):
            m = n[part]
            post = np.repeat(self.first[k[part]] - (np.cumsum(m) - m), m) + np.arange(m.sum())
            win, diagonal = self.win[post], np.repeat(at[part], m) - self.off[post] + WINDOW
            band = diagonal // (self.edits[win] + 1)
            key, back = np.unique(np.concatenate([keys, win << 40 | (band + 1), win << 40 | band]), return_inverse=True)
            counts = np.bincount(back, np.concatenate([counts, np.ones(2 * len(win), np.int64)]), len(key)).astype(np.int64)
            keys = key
        win, band = keys >> 40, (keys & ((1 << 40) - 1)) - 1
        ok = counts >= self.least[win]
        win, band = win[ok], band[ok]
        return win, band * (self.edits[win] + 1) - WINDOW

    def places(self, win: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Row and place (index of ``item`` and ``start``) of every owner of each window."""
        n = self.owner_first[win + 1] - self.owner_first[win]
        return np.repeat(np.arange(len(win)), n), self.owner[np.repeat(self.owner_first[win] - (np.cumsum(n) - n), n) + np.arange(int(n.sum()))]

    def runs(self, a: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """(item, start in the item, place) of the runs of SHORT characters that the text shares with items."""
        h = grams(a, SHORT)
        at = np.flatnonzero(self.run_seen[h >> np.uint64(64 - _BITS)])
        lo, hi = (np.searchsorted(self.run, h[at], side=x) for x in ("left", "right"))
        n = hi - lo
        k = np.repeat(lo - (np.cumsum(n) - n), n) + np.arange(n.sum())
        at = np.repeat(at, n)
        same = np.ones(len(k), bool)
        for i in range(SHORT):
            same &= a[at + i] == self.letters[self.run_at[k] + i]
        return self.run_item[k][same], self.run_start[k][same], at[same]

    def quotes(self, a: np.ndarray) -> Iterator[tuple[int, int, np.ndarray]]:
        """(item, length, places) of the short items that the text holds whole."""
        word = None
        for n, items in self.whole.items():
            h = grams(a, n)
            keys = np.array(sorted(items), np.uint64)
            at = np.flatnonzero(np.isin(h, keys))
            for key in np.unique(h[at]):
                places = at[h[at] == key]
                for item, code in items[int(key)]:
                    m = len(code)
                    here = places[places + m <= len(a)]
                    here = here[(a[here[:, None] + np.arange(m)] == code).all(1)]
                    if len(here):
                        word = np.concatenate([[False], in_word(a), [False]]) if word is None else word
                        here = here[~(word[here] & word[here + 1]) & ~(word[here + m] & word[here + m + 1])]
                        yield item, m, here

    def verify(self, a: np.ndarray, win: np.ndarray, first: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Least edits of each region, and the diagonal where the alignment ends.

        Row i of the table holds the alignments of the window's first i
        characters that end on diagonal k of the band.
        """
        reach = 2 * (self.most + 1) + 2 * self.most + 1
        text = np.zeros(len(a) + 2 * (WINDOW + reach), np.uint32)
        text[WINDOW + reach : WINDOW + reach + len(a)] = a
        best, where = np.zeros(len(win), np.int64), np.zeros(len(win), np.int64)
        k = np.arange(reach, dtype=np.int16)
        for lo in range(0, len(win), 2048):
            w, f = win[lo : lo + 2048], first[lo : lo + 2048]
            base = f - self.edits[w] + WINDOW + reach
            row = np.zeros((len(w), reach), np.int16)
            done = np.full((len(w), reach), 999, np.int16)
            for i in range(WINDOW):
                t = text[(base + i)[:, None] + k]
                new = row + (t != self.codes[w, i][:, None])
                new[:, :-1] = np.minimum(new[:, :-1], row[:, 1:] + 1)
                row = np.minimum.accumulate(new - k, axis=1) + k
                last = self.length[w] == i + 1
                if last.any():
                    done[last] = row[last]
            best[lo : lo + 2048], where[lo : lo + 2048] = done.min(1), f - self.edits[w] + done.argmin(1)
        return best, where


def hits(index: Windows, texts: list[str | None]) -> Iterator[tuple[np.ndarray, ...]]:
    """(row, item, window, edits, place) of what the texts share with the items; rows are numbers in the list."""
    gap = "\0" * (index.most + 1)
    texts = [(i, t) for i, t in enumerate(texts) if t]
    lo = 0
    while lo < len(texts):
        hi, n = lo, 0
        while hi < len(texts) and (hi == lo or n + len(texts[hi][1]) <= PIECE):
            n += len(texts[hi][1]) + len(gap)
            hi += 1
        ends = np.cumsum([len(t) + len(gap) for _, t in texts[lo:hi]])
        a = folded(gap.join(t for _, t in texts[lo:hi]))
        for e in ends[:-1]:
            a[e - len(gap) : e] = 0
        a, places = squeezed(a)
        rows = np.array([i for i, _ in texts[lo:hi]], np.int64)
        for o in range(0, max(1, len(a) - 2 * WINDOW), PIECE - 2 * WINDOW):
            yield from _hits_of(index, a[o : o + PIECE], places[o : o + PIECE], ends, rows)
        lo = hi


def _hits_of(index: Windows, a: np.ndarray, places: np.ndarray, ends: np.ndarray, rows: np.ndarray) -> Iterator[tuple[np.ndarray, ...]]:
    """`hits` of one piece of joined texts, which end at ``ends``; ``places`` are those before squeezing."""

    def least(item, win, edits, where, length, expand: bool = False) -> tuple[np.ndarray, ...]:
        """The least edits and the first place of each (document, window), for all owners of a window."""
        p = np.searchsorted(ends, places[np.clip(where + length // 2, 0, len(a) - 1)], side="right")
        begin = np.maximum(places[np.clip(where, 0, len(a) - 1)] - np.concatenate([[0], ends[:-1]])[p], 0)
        by = np.lexsort((win, item, p))
        new = np.ones(len(by), bool)
        new[1:] = (np.diff(p[by]) != 0) | (np.diff(item[by]) != 0) | (np.diff(win[by]) != 0)
        first = np.flatnonzero(new)
        if len(first):
            edits, begin = np.minimum.reduceat(edits[by], first), np.minimum.reduceat(begin[by], first)
        p, item, win = (x[by][first] for x in (p, item, win))
        if expand:
            row, place = index.places(win)
            p, edits, begin = p[row], edits[row], begin[row]
            item, win = index.item[place], index.start[place] << 8 | index.length[win[row]]
        return rows[p], item, win, edits, begin

    for item, m, where in index.quotes(a):
        none = np.zeros(len(where), np.int64)
        yield least(none + item, none, none, where, m)
    item, start, where = index.runs(a)
    if len(item):
        yield least(item, start << 8 | SHORT, np.zeros(len(item), np.int64), where, SHORT)
    win, first = index.regions(a)
    if len(win):
        edits, where = index.verify(a, win, first)
        ok = edits <= index.edits[win]
        win, edits, where = win[ok], edits[ok], where[ok]
        if len(win):
            yield least(np.zeros(len(win), np.int64), win, edits, where, index.length[win], True)


def chunks(benchmark: DataFrame, item_col: str, item_text: str, rate: float) -> Iterator[Windows]:
    """Indexes of the items in chunks of about CHUNK q-grams; one index without items if there are none."""
    items = benchmark.select(F.col(item_col).cast("long").alias("id"), F.col(item_text).alias("text")).where("text is not null").toLocalIterator()
    chunk, n, some = [], 0, False
    for r in items:
        chunk.append((r.id, r.text))
        n += PER_CHARACTER * len(r.text)
        if n >= CHUNK:
            yield Windows(chunk, rate)
            chunk, n, some = [], 0, True
    if chunk or not some:
        yield Windows(chunk, rate)


def leaks(docs: DataFrame, benchmark: DataFrame, id_col: str = "doc_id", text_col: str = "text", item_col: str = "item_id", item_text: str = "text", rate: float = RATE) -> DataFrame:
    """One row per (id, item) that leaks: windows found, least edits, first position (0-based)."""
    source = docs.select(F.col(id_col).cast("long").alias("id"), F.col(text_col).alias("text"))

    def scan(index: Windows):
        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for b in batches:
                for row, *found in hits(index, b.column(1).to_pylist()):
                    yield pa.RecordBatch.from_arrays([b.column(0).take(pa.array(row)), *(pa.array(np.asarray(x, np.int64)) for x in found)], ["id", "item", "win", "edits", "at"])

        return run

    found = [source.mapInArrow(scan(index), "id long, item long, win long, edits long, at long") for index in chunks(benchmark, item_col, item_text, rate)]
    return reduce(DataFrame.union, found).groupBy("id", "item").agg(F.countDistinct("win").alias("windows"), F.min("edits").alias("edits"), F.min("at").alias("at"))


def without_leaks(docs: DataFrame, benchmark: DataFrame, text_col: str = "text", item_col: str = "item_id", item_text: str = "text", rate: float = RATE) -> DataFrame:
    """The rows of ``docs`` whose texts leak nothing, judged row by row whatever their ids; one pass, no shuffle.

    Each chunk of the benchmark filters what the chunk before it left.
    """
    names, schema = docs.columns, docs.schema

    def scan(index: Windows, at: int):
        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for b in batches:
                clean = np.ones(b.num_rows, bool)
                for row, *_ in hits(index, b.column(at).to_pylist()):
                    clean[row] = False
                yield b if clean.all() else b.filter(pa.array(clean))

        return run

    for index in chunks(benchmark, item_col, item_text, rate):
        docs = docs.mapInArrow(lambda batches, run=scan(index, names.index(text_col)): trimmed(run(batches)), schema)
    return docs


def op2_decontaminate(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = leaks(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))
    return found.select(F.col("id").alias("doc_id"), F.col("item").alias("item_id"), F.col("windows").alias("n_windows"), "edits", F.col("at").alias("start"))
