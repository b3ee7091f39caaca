"""A compact n-gram trie: Elias-Fano levels of keys and pointers, 8-bit probabilities, mapped.

Level 1 holds 64-bit word hashes in order.  A deeper level holds, for each
node of the level above, the 32-bit keys of the words that follow it.  The
keys of a level form one monotone sequence once the rank of the context is put
before them; the first child of each node is a monotone pointer.  A query
walks down: the pointers of a context bound its successors, and a successor
search inside that range finds the word.  Many queries go side by side; no
level is ever decoded.

Level 1 stores exact counts, deeper levels an 8-bit code of the smoothed
probability mass of the n-gram in its context, and all levels but the last an
8-bit code of the weight with which the node backs off as a context.
"""

from __future__ import annotations

import json
import mmap

import numpy as np

#: Probability codes: 0 for none, 1 to 255 for powers of ten from -FLOOR to 0.
FLOOR = 8.0


def quantised(p: np.ndarray) -> np.ndarray:
    with np.errstate(divide="ignore"):
        return np.where(p > 0, np.clip(np.rint((np.log10(np.maximum(p, 1e-300)) / FLOOR + 1) * 254) + 1, 1, 255), 0).astype(np.uint8)


#: Probability of each code.
DECODED = np.concatenate([[0.0], 10.0 ** ((np.arange(255) / 254 - 1) * FLOOR)])


#: Queries answered side by side.
SLICE = 1 << 16


class EliasFano:
    """A monotone sequence: packed low bits, and unary gaps of the high parts with a directory of the ones before each word of 64 bits."""

    def __init__(self, n: int, low_bits: int, top: int, low: np.ndarray, high: np.ndarray, ranks: np.ndarray):
        self.n, self.low_bits, self.top, self.low, self.high, self.ranks = n, low_bits, top, low, high, ranks
        self.zeros = 64 * np.arange(len(ranks)) - ranks

    @classmethod
    def build(cls, values: np.ndarray) -> "EliasFano":
        values = np.asarray(values, np.uint64)
        n = len(values)
        last = int(values[-1]) if n else 0
        b = max(0, (last // n).bit_length() - 1) if n else 0
        size = n + (last >> b) + 1
        bits = np.zeros((size // 64 + 2) * 64, np.uint8)  # and a spare word
        bits[(values >> np.uint64(b)).astype(np.int64) + np.arange(n)] = 1
        high = np.packbits(bits, bitorder="little").view(np.uint64)
        low = np.zeros(n * b // 64 + 2, np.uint64)
        if b and n:
            value, place = values & np.uint64((1 << b) - 1), np.arange(n) * b
            word, off = place >> 6, (place & 63).astype(np.uint64)
            first = np.flatnonzero(np.concatenate([[True], word[1:] != word[:-1]]))
            low[word[first]] += np.add.reduceat(value << off, first)  # bits of different values never meet
            over = np.flatnonzero(off + np.uint64(b) > 64)
            low[word[over] + 1] += value[over] >> (np.uint64(64) - off[over])
        ones = np.concatenate([[0], np.cumsum(np.bitwise_count(high), dtype=np.int64)])
        return cls(n, b, last >> b, low, high, ones)

    def _select(self, i: np.ndarray, flip: bool) -> np.ndarray:
        """Place of the i-th one (or zero) of the high bits: its word by the directory, then by halving the word."""
        ranks = self.zeros if flip else self.ranks
        word = np.searchsorted(ranks, i, side="right") - 1
        rest = (i - ranks[word]).astype(np.uint8)
        w = self.high[word]
        if flip:
            w = ~w
        place = word << 6
        for bits in (32, 16, 8, 4, 2, 1):
            low = np.bitwise_count(w & np.uint64((1 << bits) - 1))
            up = rest >= low
            rest -= low * up
            shift = up * np.uint8(bits)
            w >>= shift.astype(np.uint64)
            place += shift
        return place

    def _low(self, i: np.ndarray) -> np.ndarray:
        if not self.low_bits:
            return np.zeros(len(i), np.uint64)
        place = i * self.low_bits
        word, off = place >> 6, (place & 63).astype(np.uint64)
        value = self.low[word] >> off
        far = off > 0
        value[far] |= self.low[word[far] + 1] << (np.uint64(64) - off[far])
        return value & np.uint64((1 << self.low_bits) - 1)

    def at(self, i: np.ndarray) -> np.ndarray:
        """Values at the places i."""
        i = np.asarray(i, np.int64)
        parts = [np.zeros(0, np.uint64)]
        for lo in range(0, len(i), SLICE):
            p = i[lo : lo + SLICE]
            parts.append((self._select(p, False) - p).astype(np.uint64) << np.uint64(self.low_bits) | self._low(p))
        return np.concatenate(parts)

    def find(self, x: np.ndarray, first: np.ndarray | int = 0, end: np.ndarray | int | None = None) -> np.ndarray:
        """Place in [first, end) of each value x, or -1: the successor by its high part, then by its low bits."""
        x = np.asarray(x, np.uint64)
        out = np.full(len(x), -1, np.int64)
        if not self.n:
            return out
        first, end = (np.broadcast_to(np.asarray(v, np.int64), len(x)) for v in (first, self.n if end is None else end))
        high = (x >> np.uint64(self.low_bits)).astype(np.int64)
        ask = np.flatnonzero((first < end) & (high <= self.top) & (x >> np.uint64(self.low_bits) <= np.uint64(self.top)))
        for at in range(0, len(ask), SLICE):
            q = ask[at : at + SLICE]
            h, want = high[q], x[q] & np.uint64((1 << self.low_bits) - 1)
            # values of this high part: the ones after the h-th zero
            place = np.where(h > 0, self._select(np.maximum(h - 1, 0), True) + 1, 0)
            word, off = place >> 6, (place & 63).astype(np.uint64)
            bits = self.high[word] >> off
            far = off > 0
            bits[far] |= self.high[word[far] + 1] << (np.uint64(64) - off[far])
            count = np.bitwise_count(bits & ~(bits + np.uint64(1))).astype(np.int64)
            long = np.flatnonzero(count == 64)
            count[long] = self._select(h[long], True) - place[long]
            lo = place - h
            lo, hi = np.maximum(lo, first[q]), np.minimum(lo + count, end[q])
            stop, live = hi.copy(), np.flatnonzero(lo < hi)
            while len(live):
                mid = (lo[live] + hi[live]) >> 1
                less = self._low(mid) < want[live]
                lo[live] = np.where(less, mid + 1, lo[live])
                hi[live] = np.where(less, hi[live], mid)
                live = live[lo[live] < hi[live]]
            inside = np.flatnonzero(lo < stop)
            same = inside[self._low(lo[inside]) == want[inside]]
            out[q[same]] = lo[same]
        return out


class NgramTrie:
    """Levels as mapped arrays; see the module."""

    def __init__(self, levels: list[dict]):
        self.levels = levels

    @staticmethod
    def packed(keys: np.ndarray, counts: np.ndarray, deeper: list[tuple[np.ndarray, np.ndarray, np.ndarray]], mu: tuple[float, ...]) -> list:
        """The bytes of a trie in pieces.  ``deeper`` has (parent rank, 32-bit key, count) of each level, ordered by parent and key.

        Counts of a node's children sum to at most its own count; ``mu`` is
        the smoothing mass added to the counts of each level's contexts.
        """
        order = len(deeper) + 1
        levels, above = [{"keys": EliasFano.build(keys), "counts": counts.astype(np.uint64)}], counts.astype(np.float64)
        for k, (parent, key, count) in enumerate(deeper):
            mass = mu[k]
            levels[-1]["pointers"] = EliasFano.build(np.searchsorted(parent, np.arange(len(above) + 1)))
            levels[-1]["backoff"] = quantised(mass / (above + mass))
            levels.append({"keys": EliasFano.build(parent.astype(np.uint64) << np.uint64(32) | key), "probs": quantised(count / (above[parent] + mass))})
            above = count.astype(np.float64)
        head, arrays, at = [], [], 0
        for level in levels:
            entry = {}
            for name, x in level.items():
                parts = {"": x} if isinstance(x, np.ndarray) else {".low": x.low, ".high": x.high, ".ranks": x.ranks}
                entry[name] = {"ef": None if isinstance(x, np.ndarray) else [x.n, x.low_bits, x.top], "parts": {}}
                for suffix, a in parts.items():
                    entry[name]["parts"][suffix] = [at, len(a), a.dtype.str]
                    arrays.append(a)
                    at += -(-a.nbytes // 8) * 8
            head.append(entry)
        text = json.dumps({"order": order, "levels": head}).encode()
        return [len(text).to_bytes(8, "little") + text + b" " * (-len(text) % 8), *(part for a in arrays for part in (a.data, b"\0" * (-a.nbytes % 8)))]

    @classmethod
    def write(cls, path: str, *parts) -> None:
        """`packed` into a file; takes the arguments of `packed`."""
        with open(path, "wb") as f:
            for x in cls.packed(*parts):
                f.write(x)

    @classmethod
    def open(cls, path: str) -> "NgramTrie":
        return cls._read(np.memmap(path, np.uint8, "r"))

    @classmethod
    def mapped(cls, *parts) -> "NgramTrie":
        """`packed` into anonymous mapped memory, for a trie that lives as long as a task."""
        pieces = [memoryview(x).cast("B") for x in cls.packed(*parts) if len(x)]
        memory = mmap.mmap(-1, sum(map(len, pieces)))
        for x in pieces:
            memory.write(x)
        return cls._read(np.frombuffer(memory, np.uint8))

    @classmethod
    def _read(cls, data: np.ndarray) -> "NgramTrie":
        n = int.from_bytes(data[:8].tobytes(), "little")
        base = 8 + n + (-n % 8)
        levels = []
        for entry in json.loads(data[8 : 8 + n].tobytes())["levels"]:
            level = {}
            for name, x in entry.items():
                parts = {s: data[base + at : base + at + m * np.dtype(t).itemsize].view(t) for s, (at, m, t) in x["parts"].items()}
                level[name] = parts[""] if x["ef"] is None else EliasFano(*x["ef"], parts[".low"], parts[".high"], parts[".ranks"])
            levels.append(level)
        return cls(levels)

    def lookup(self, keys: np.ndarray, deeper: list[tuple[np.ndarray, np.ndarray]]) -> list[np.ndarray]:
        """Nodes of many n-grams at once, -1 where absent; ``deeper`` has (rank of the parent query, key).

        A context's pointers say where its successors begin and end; the word
        is sought among them only.
        """
        nodes = [self.levels[0]["keys"].find(keys)]
        for k, (parent, key) in enumerate(deeper):
            found = np.full(len(parent), -1, np.int64)
            above = nodes[-1][parent] if len(parent) else found
            known = np.flatnonzero(above >= 0)
            if len(known):
                pointers, below = self.levels[k]["pointers"], self.levels[k + 1]["keys"]
                asked = above[known]
                new = np.concatenate([[True], asked[1:] != asked[:-1]])  # questions come by context
                context, back = asked[new], np.cumsum(new) - 1
                first, end = pointers.at(context).astype(np.int64)[back], pointers.at(context + 1).astype(np.int64)[back]
                found[known] = below.find(above[known].astype(np.uint64) << np.uint64(32) | key[known].astype(np.uint64), first, end)
            nodes.append(found)
        return nodes
