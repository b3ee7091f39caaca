"""Competing methods inside a task: the distinct windows of the texts against a dictionary that travels.

A text is read once and never leaves its task.  Equal windows, as long as the
longest span, are compared with the dictionary once; which entities a window
is compared with is what the methods differ in: all of them (brute force),
those one of whose pieces it holds near its place (span join), those whose
deletion neighbourhood it meets, or those of whose grams it holds enough.  What
is found is the exact distance.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from dictspan.functions.kernels import bounded, even_cuts, padded
from dictspan.functions.share import share, shared_value
from dictspan.operators.extract import CANDIDATES, MATCHES, TEXT, joined_pieces, pieces_of
from dictspan.sources.tables import spread

#: Entities, and characters of them, that may travel.
ENTITIES, CHARACTERS = 500_000, 1 << 24
#: Windows that a task remembers, and characters of them.
KNOWN, KNOWN_CHARACTERS = 1 << 18, 1 << 23
#: Bits of the table that tells which hashes may be in the index.
BITS = 22

_BASE = 0x9E3779B97F4A7C15
_INVERSE = pow(_BASE, -1, 1 << 64)
_MIX = np.uint64(0xBF58476D1CE4E5B9)


def _powers(base: int, n: int) -> np.ndarray:
    out = np.full(n, base, np.uint64)
    out[:1] = 1
    return np.multiply.accumulate(out)


def _mixed(h: np.ndarray) -> np.ndarray:
    h = (h ^ (h >> np.uint64(31))) * _MIX
    return (h ^ (h >> np.uint64(29))) * _MIX


def near(mat: np.ndarray, who: np.ndarray, size: np.ndarray, text: np.ndarray, at: np.ndarray, room: np.ndarray, tau: int) -> tuple[np.ndarray, ...]:
    """(pair, length, distance) of the spans at ``at`` within tau of word ``who``; one array for each cell of the bands."""
    far = np.int8(100)
    live, end = np.arange(len(at)), size[who]
    shortest = int(end.min()) if len(end) else 0
    band = [np.where(room >= c - tau, np.int8(min(c - tau, 100)), far) if c >= tau else np.full(len(at), far) for c in range(2 * tau + 1)]
    chars: dict[int, np.ndarray] = {}
    found = [(np.zeros(0, np.int64),) * 3]
    depth = 0
    while len(live):
        best = np.minimum.reduce(band)
        keep = best <= tau
        if depth >= shortest:
            done = end == depth
            for c, cell in enumerate(band):
                pair = np.flatnonzero(done & (cell <= tau))
                if depth + c - tau > 0:
                    found.append((live[pair], np.full(len(pair), depth + c - tau), cell[pair].astype(np.int64)))
            keep &= ~done
        if keep.sum() * 4 < 3 * len(live) or depth >= shortest:
            live, who, at, room, end, *band = (x[keep] for x in (live, who, at, room, end, *band))
            chars = {j: x[keep] for j, x in chars.items()}
            if not len(live):
                break
        depth += 1
        char, new = mat[who, depth - 1], []
        for c, cell in enumerate(band):
            j = depth + c - tau
            if j < 0:
                new.append(np.full(len(live), far))
                continue
            if j > 0 and j not in chars:
                chars[j] = text[np.minimum(at + (j - 1), len(text) - 1)]
            x = cell + (chars[j] != char) if j > 0 else np.full(len(live), far)
            if c < 2 * tau:
                x = np.minimum(x, band[c + 1] + np.int8(1))
            if c > 0:
                x = np.minimum(x, new[c - 1] + np.int8(1))
            new.append(np.where(room >= j, np.minimum(x, far), far))
        chars.pop(depth - tau, None)
        band = new
    return tuple(np.concatenate(x) for x in zip(*found))


def distinct(x: np.ndarray) -> np.ndarray:
    x = np.sort(x)
    return x[np.append(True, x[1:] != x[:-1])] if len(x) else x


class Hashes:
    """Hashes of all substrings of a text, also with one character deleted, from sums over its prefixes."""

    def __init__(self, text: np.ndarray):
        n = len(text)
        self.back = _powers(_INVERSE, n + 1)
        self.sums = np.zeros(n + 1, np.uint64)
        np.cumsum(_mixed(text.astype(np.uint64)) * _powers(_BASE, n), out=self.sums[1:])

    def of(self, at: np.ndarray, size: np.ndarray | int) -> np.ndarray:
        return _mixed((self.sums[at + size] - self.sums[at]) * self.back[at] + np.asarray(size).astype(np.uint64))

    def without(self, at: np.ndarray, size: int, drop: int) -> np.ndarray:
        s = self.sums
        rest = (s[at + drop] - s[at]) + (s[at + size] - s[at + drop + 1]) * np.uint64(_INVERSE)
        return _mixed(rest * self.back[at] + np.uint64(size - 1))


def travels_whole(entities: DataFrame) -> bool:
    """Whether the entities may be sent to every task."""
    n, chars = entities.agg(F.count("*"), F.coalesce(F.sum(F.length("entity")), F.lit(0))).first()
    return n <= ENTITIES and chars <= CHARACTERS


class Words:
    """The dictionary as arrays, and the keys under which a method finds its entities.

    ``prefix`` is the length of the heads of deletion neighbourhoods, or of the grams.
    """

    def __init__(self, ids: list, strings: list, tau: int, method: str, prefix: int = 0):
        self.tau, self.method = tau, method
        self.entity = np.array(ids, np.int64)
        self.mat, self.size = padded(strings, 1)
        self.longest = int(self.size.max()) + tau if len(ids) else 0
        keys, owners, offsets, sizes = [], [], [], set()
        cut = {"pieces": tau, "neighbourhoods": tau // 2}.get(method)
        for n in np.unique(self.size).tolist() if cut is not None else []:
            if n <= cut:
                continue
            rows = np.flatnonzero(self.size == n)
            flat = self.mat[rows, :n].ravel()
            hashes, first = Hashes(flat), np.arange(len(rows)) * n
            ends = even_cuts(n, cut)
            for a, b in zip([0, *ends[:-1]], ends):
                k = b - a if method == "pieces" else min(prefix, b - a)
                found = [hashes.of(first + a, k)]
                sizes |= {k}
                if method == "neighbourhoods":
                    found += [hashes.without(first + a, k, j) for j in range(k)]
                    sizes |= {k - 1, k + 1}
                for h in found:
                    keys.append(h)
                    owners.append(rows)
                    offsets.append(np.full(len(rows), a))
        #: votes by grams that a span of each entity has at least; where that is none, every start is compared
        self.votes = self.size - prefix + 1 - prefix * tau
        self.weak = np.flatnonzero(self.votes <= 0) if method == "grams" else np.zeros(0, np.int64)
        for n in np.unique(self.size).tolist() if method == "grams" else []:
            rows = np.flatnonzero((self.size == n) & (self.votes > 0))
            flat = self.mat[rows, :n].ravel()
            hashes, first = Hashes(flat), np.arange(len(rows)) * n
            for a in range(n - prefix + 1 if len(rows) else 0):
                keys.append(hashes.of(first + a, prefix))
                owners.append(rows)
                offsets.append(np.zeros(len(rows), np.int64))
                sizes |= {prefix}
        self.sizes = sorted(sizes - {0})
        key, owner, offset = (np.concatenate(x) if x else np.zeros(0, t) for x, t in ((keys, np.uint64), (owners, np.int64), (offsets, np.int64)))
        by = np.lexsort((offset, owner, key))
        key, owner, offset = key[by], owner[by], offset[by]
        new = np.ones(len(key), bool)
        new[1:] = (key[1:] != key[:-1]) | (owner[1:] != owner[:-1]) | (offset[1:] != offset[:-1])
        key, self.owner, self.offset = key[new], owner[new], offset[new]
        self.key, first = np.unique(key, return_index=True)
        self.first = np.append(first, len(key))
        self.maybe = np.zeros(1 << BITS, bool)
        self.maybe[self.key >> np.uint64(64 - BITS)] = True

    def _met(self, hashes: Hashes, n: int) -> tuple[np.ndarray, np.ndarray]:
        """(place, key) where a window of the text has a key of the index."""
        places, found = [], []
        for k in self.sizes:
            at = np.arange(max(0, n - k + 1))
            for j in range(-1, k if self.method == "neighbourhoods" else 0):
                h = hashes.of(at, k) if j < 0 else hashes.without(at, k, j)
                hit = np.flatnonzero(self.maybe[h >> np.uint64(64 - BITS)])
                key = np.minimum(np.searchsorted(self.key, h[hit]), len(self.key) - 1)
                ok = self.key[key] == h[hit]
                places.append(hit[ok])
                found.append(key[ok])
        if not places:
            return np.zeros(0, np.int64), np.zeros(0, np.int64)
        place, key = np.concatenate(places), np.concatenate(found)
        both = distinct(place * len(self.key) + key)
        return both // len(self.key), both % len(self.key)

    def candidates(self, hashes: Hashes, n: int, start: np.ndarray) -> Iterator[tuple[np.ndarray, np.ndarray]]:
        """(number of the start, entity) pairs that the method compares, each once; ``start`` is sorted."""
        if not len(start) or not len(self.entity):
            return
        every = np.arange(len(self.entity)) if self.method == "all" else self.weak
        for part in bounded(np.full(len(start), len(every)), CANDIDATES) if len(every) else []:
            yield np.repeat(part, len(every)), np.tile(every, len(part))
        if not len(self.key):
            return
        if self.method == "grams":
            yield from self._voted(hashes, n, start)
            return
        number = np.full(n + 1, -1, np.int64)
        number[start] = np.arange(len(start))
        place, key = self._met(hashes, n)
        # a window that meets a key begins its piece's offset before, shifted by at most tau
        size = (self.first[key + 1] - self.first[key]) * (2 * self.tau + 1)
        carry = np.zeros(0, np.int64)
        reach = self.longest + self.tau
        for part in bounded(size, CANDIDATES) if len(key) else []:
            c = self.first[key[part] + 1] - self.first[key[part]]
            post = np.repeat(self.first[key[part]] - (np.cumsum(c) - c), c) + np.arange(int(c.sum()))
            at = (np.repeat(place[part], c) - self.offset[post])[:, None] + np.arange(-self.tau, self.tau + 1)
            who = np.repeat(self.owner[post], 2 * self.tau + 1)
            at = at.ravel()
            ok = (at >= 0) & (at < n)
            at, who = at[ok], who[ok]
            ok = number[at] >= 0
            pairs = distinct(np.concatenate([carry, number[at[ok]] * len(self.entity) + who[ok]]))
            # starts that later places can reach wait, so that no pair comes twice
            last = np.searchsorted(start, place[part[-1]] - reach)
            split = np.searchsorted(pairs, last * len(self.entity))
            pairs, carry = pairs[:split], pairs[split:]
            if len(pairs):
                yield pairs // len(self.entity), pairs % len(self.entity)
        if len(carry):
            yield carry // len(self.entity), carry % len(self.entity)

    def _voted(self, hashes: Hashes, n: int, start: np.ndarray) -> Iterator[tuple[np.ndarray, np.ndarray]]:
        """(number of the start, entity) pairs where a span as long as the longest holds enough grams of the entity."""
        number = np.full(n + 1, -1, np.int64)
        number[start] = np.arange(len(start))
        place, key = self._met(hashes, n)
        size = self.first[key + 1] - self.first[key]
        carry, before = np.zeros(0, np.int64), -1
        for part in bounded(size, CANDIDATES) if len(key) else []:
            post = np.repeat(self.first[key[part]] - (np.cumsum(size[part]) - size[part]), size[part]) + np.arange(int(size[part].sum()))
            ballot = np.sort(np.concatenate([carry, self.owner[post] * (n + 1) + np.repeat(place[part], size[part])]))
            who, at = ballot // (n + 1), ballot % (n + 1)
            # starts whose votes are all in are decided now; the others need no vote before them
            upto = n if part[-1] == len(key) - 1 else int(place[part[-1]]) - self.longest
            full = np.arange(len(who)) + self.votes[who] - 1
            one = np.flatnonzero(full < len(who))
            one = one[who[full[one]] == who[one]]
            hi, lo = np.minimum(at[one], upto), at[full[one]] - (self.size[who[one]] + self.tau - self.sizes[0])
            lo = np.maximum(lo, before + 1)
            same = np.flatnonzero(who[one][1:] == who[one][:-1]) + 1
            lo[same] = np.maximum(lo[same], at[one[same - 1]] + 1)
            carry, before = ballot[at > upto], max(before, upto)
            some = np.flatnonzero(hi >= lo)
            one, lo, many = one[some], lo[some], (hi - lo + 1)[some]
            for few in bounded(many, CANDIDATES) if len(one) else []:
                s = np.repeat(lo[few] - (np.cumsum(many[few]) - many[few]), many[few]) + np.arange(int(many[few].sum()))
                w = np.repeat(who[one[few]], many[few])
                ok = number[s] >= 0
                if ok.any():
                    yield number[s[ok]], w[ok]

    def matched(self, text: np.ndarray, hashes: Hashes, start: np.ndarray, room: np.ndarray) -> tuple[np.ndarray, ...]:
        """(number of the start, entity, length, distance) of all spans at these starts, sorted."""
        found = [(np.zeros(0, np.int64),) * 4]
        for row, who in self.candidates(hashes, len(text), start):
            ok = room[row] >= self.size[who] - self.tau
            row, who = row[ok], who[ok]
            for lo in range(0, len(row), CANDIDATES):
                r, w = row[lo : lo + CANDIDATES], who[lo : lo + CANDIDATES]
                pair, length, dist = near(self.mat, w, self.size, text, start[r], room[r], self.tau)
                found.append((r[pair], w[pair], length, dist))
        row, who, length, dist = (np.concatenate(x) for x in zip(*found))
        by = np.argsort(row, kind="stable")
        return row[by], who[by], length[by], dist[by]


class Known:
    """Windows that were compared already, with what was found in them."""

    def __init__(self, words: Words):
        self.words, self.width = words, max(1, words.longest)
        self.clear()

    def clear(self) -> None:
        self.key, self.slot = np.zeros(0, np.uint64), np.zeros(0, np.int64)
        self.codes, self.first = np.zeros((0, self.width), np.uint32), np.zeros(1, np.int64)
        self.found = [np.zeros(0, np.int64)] * 3

    def learn(self, text: np.ndarray, hashes: Hashes, key: np.ndarray, start: np.ndarray, room: np.ndarray) -> None:
        if len(self.codes) + len(key) > min(KNOWN, KNOWN_CHARACTERS // self.width):
            self.clear()
        row, *rest = self.words.matched(text, hashes, start, room)
        at = start[:, None] + np.arange(self.width)
        new = np.where(np.arange(self.width) < room[:, None], text[np.minimum(at, len(text) - 1)], 0).astype(np.uint32)
        slot = np.concatenate([self.slot, np.arange(len(key)) + len(self.codes)])
        keys = np.concatenate([self.key, key])
        by = np.argsort(keys)
        self.key, self.slot = keys[by], slot[by]
        self.codes = np.concatenate([self.codes, new])
        self.first = np.concatenate([self.first, self.first[-1] + np.cumsum(np.bincount(row, minlength=len(start)))])
        self.found = [np.concatenate(x) for x in zip(self.found, rest)]

    def places(self, key: np.ndarray) -> np.ndarray:
        """Slot of each key, -1 for those that are not known."""
        if not len(self.key):
            return np.full(len(key), -1)
        at = np.minimum(np.searchsorted(self.key, key), len(self.key) - 1)
        return np.where(self.key[at] == key, self.slot[at], -1)

    def spans(self, text: np.ndarray, start: np.ndarray, room: np.ndarray) -> Iterator[tuple[np.ndarray, ...]]:
        """(number of the start, entity, length, distance) of all spans that begin at these places."""
        hashes = Hashes(text)
        key, rep, back = np.unique(hashes.of(start, room), return_index=True, return_inverse=True)
        if (fresh := self.places(key) < 0).any():
            if len(self.codes) + int(fresh.sum()) > min(KNOWN, KNOWN_CHARACTERS // self.width):
                self.clear()
                fresh[:] = True
            by = np.flatnonzero(fresh)[np.argsort(rep[fresh])]
            self.learn(text, hashes, key[by], start[rep[by]], room[rep[by]])
        slot = self.places(key)[back]
        same = np.ones(len(start), bool)
        for k in range(self.width):
            same &= np.where(k < room, text[np.minimum(start + k, len(text) - 1)], 0) == self.codes[slot, k]
        count = np.where(same, self.first[slot + 1] - self.first[slot], 0)
        some = np.flatnonzero(count)
        for part in bounded(count[some], CANDIDATES) if len(some) else []:
            p = some[part]
            row = np.repeat(p, count[p])
            at = np.repeat(self.first[slot[p]] - (np.cumsum(count[p]) - count[p]), count[p]) + np.arange(len(row))
            yield row, *(x[at] for x in self.found)
        if not same.all():  # another window with the same hash
            odd = np.flatnonzero(~same)
            row, *rest = self.words.matched(text, hashes, start[odd], room[odd])
            yield odd[row], *rest


def spans_within(docs: DataFrame, entities: DataFrame, tau: int, method: str, prefix: int = 0) -> DataFrame:
    """All matches by one of the methods; each row of ``docs`` gives its own."""
    some = entities.select("entity_id", "entity").where("entity is not null").toArrow()
    shared = share(docs.sparkSession, Words(some.column(0).to_pylist(), some.column(1).to_pylist(), tau, method, prefix))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        words = shared_value(shared)
        known = Known(words)
        for b in batches:
            for group in pieces_of(b.column(1).to_pylist(), known.width, min(TEXT, max(1, KNOWN_CHARACTERS // known.width))):
                text, begin, end = joined_pieces(group)
                own = [np.arange(g[2], g[3]) + a for g, a in zip(group, begin.tolist())]
                start, piece = np.concatenate(own), np.repeat(np.arange(len(group)), [len(x) for x in own])
                room = np.minimum(known.width, end[piece] - start)
                rows, offset = (np.array([g[k] for g in group]) for k in (0, 1))
                for at, who, length, dist in known.spans(text, start, room):
                    if len(at):
                        p, local = piece[at], start[at] - begin[piece[at]]
                        spans = [group[i][4][a : a + k] for i, a, k in zip(p.tolist(), local.tolist(), length.tolist())]
                        yield pa.RecordBatch.from_arrays([b.column(0).take(pa.array(rows[p])), pa.array(words.entity[who], pa.int64()), pa.array((local + offset[p] + 1).astype(np.int32)), pa.array(length.astype(np.int32)), pa.array(spans, pa.string()), pa.array(dist.astype(np.int32))], [c.split()[0] for c in MATCHES.split(", ")])

    return spread(docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text")).mapInArrow(run, MATCHES)
