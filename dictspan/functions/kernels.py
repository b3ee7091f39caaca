"""numpy kernels: segment trie with failure links, band arrays, shared extension, split search.

Texts are arrays of code points; several texts lie in one array, separated by
``GAP``, which no pattern holds.  Positions are 0-based here.
"""

from __future__ import annotations

import numpy as np

GAP = 0
#: Numbers in the stacks of bands that are held at once.
STACK = 1 << 23
#: Rows of large tables that are worked on at once.
BLOCK = 1 << 16
#: A distance above every bound, in bands of bytes and in wider ones.
FAR, FARTHER = np.int8(100), np.int16(999)


def codes(text: str) -> np.ndarray:
    """Code points plus one, so that zero is free for gaps and padding."""
    return np.frombuffer(text.encode("utf-32-le", "surrogatepass"), np.uint32) + np.uint32(1)


def padded(strings: list[str], width: int | None = None) -> tuple[np.ndarray, np.ndarray]:
    """Code matrix (strings, width) and lengths."""
    size = np.fromiter(map(len, strings), np.int64, len(strings))
    out = np.zeros((len(strings), max(int(size.max()) if len(size) else 0, width or 0)), np.uint32)
    for lo in range(0, len(strings), BLOCK):
        out[lo : lo + BLOCK][np.arange(out.shape[1]) < size[lo : lo + BLOCK, None]] = codes("".join(strings[lo : lo + BLOCK]))
    return out, size


def narrow(mat: np.ndarray) -> np.ndarray:
    """The same codes in as few bytes as they need, the largest number of which stays free for other characters."""
    return mat.astype(np.min_scalar_type(int(mat.max()) + 1 if mat.size else 0))


class SegmentAutomaton:
    """Trie over strings as dense tables: children, terminals, failure and output links.

    A string may be a prefix or a suffix of another: terminals are flags on
    inner nodes, and output links chain the terminals that end at a position.
    """

    def __init__(self, child: np.ndarray, alphabet: np.ndarray, terminal: np.ndarray, depth: np.ndarray, parent: np.ndarray, fail: np.ndarray, output: np.ndarray, delta: np.ndarray | None):
        self.child, self.alphabet, self.terminal, self.depth, self.parent = child, alphabet, terminal, depth, parent
        self.fail, self.output, self.delta = fail, output, delta

    @classmethod
    def build(cls, strings: list[str], links: bool = True) -> "SegmentAutomaton":
        """Level by level: the nodes of a depth are the distinct (parent, character) pairs there."""
        mat, size = padded(strings)
        mat = narrow(mat)
        alphabet = np.unique(np.concatenate([np.zeros(0, np.uint32), *(np.unique(column) for column in mat.T)])).astype(np.uint32)
        alphabet = alphabet[alphabet > 0]
        k = len(alphabet) + 1
        at, n = np.zeros(len(strings), np.int64), 1
        parents, syms, depths, levels = [np.zeros(1, np.int64)], [np.zeros(1, np.int64)], [np.zeros(1, np.int64)], []
        final = np.where(size == 0, 0, -1)
        for d in range(mat.shape[1]):
            live = np.flatnonzero(size > d)
            pair, back = np.unique(at[live] * k + np.searchsorted(alphabet, mat[live, d]) + 1, return_inverse=True)
            at[live] = n + back
            parents.append(pair // k)
            syms.append(pair % k)
            depths.append(np.full(len(pair), d + 1))
            levels.append((n, n + len(pair)))
            n += len(pair)
            final[size == d + 1] = at[size == d + 1]
        parent, sym, depth = np.concatenate(parents), np.concatenate(syms), np.concatenate(depths)
        child = np.full((n, k), -1, np.int32)
        child[parent[1:], sym[1:]] = np.arange(1, n)
        terminal = np.full(n, -1, np.int32)
        terminal[final[::-1]] = np.arange(len(strings))[::-1]
        fail, output, delta = np.zeros(n, np.int32), np.full(n, -1, np.int32), None
        if links:
            delta = np.maximum(child, 0)
            for lo, hi in ((a, min(a + BLOCK, hi)) for lo, hi in levels for a in range(lo, hi, BLOCK)):
                if parent[lo]:
                    fail[lo:hi] = delta[fail[parent[lo:hi]], sym[lo:hi]]
                f = fail[lo:hi]
                output[lo:hi] = np.where(terminal[f] >= 0, f, output[f])
                np.copyto(delta[lo:hi], delta[f], where=child[lo:hi] < 0)
            delta[:, 0] = 0
        return cls(child, alphabet, terminal, depth.astype(np.int32), parent.astype(np.int32), fail, output, delta)

    def kept(self, search: str) -> "SegmentAutomaton":
        """With those tables only that ``walk``, or else ``scan``, reads."""
        if search == "walk":
            return SegmentAutomaton(self.child, self.alphabet, self.terminal, self.depth, None, None, None, None)
        return SegmentAutomaton(None, self.alphabet, self.terminal, self.depth, None, None, self.output, self.delta)

    @property
    def nbytes(self) -> int:
        return sum(a.nbytes for a in (self.child, self.terminal, self.depth, self.parent, self.fail, self.output)) + (self.delta.nbytes if self.delta is not None else 0)

    def symbols(self, text: np.ndarray) -> np.ndarray:
        if not len(self.alphabet):
            return np.zeros(len(text), np.int64)
        at = np.minimum(np.searchsorted(self.alphabet, text), len(self.alphabet) - 1)
        return np.where(self.alphabet[at] == text, at + 1, 0)

    def walk(self, text: np.ndarray, visit=None) -> tuple[np.ndarray, np.ndarray]:
        """(start, terminal) of every occurrence, walking down from every position at once.

        ``visit`` is called with the nodes reached at each depth.
        """
        sym = self.symbols(text)
        start, node, depth = np.arange(len(text)), np.zeros(len(text), np.int64), 0
        starts, found = [], []
        while len(start):
            ok = start + depth < len(text)
            start, node = start[ok], node[ok]
            node = self.child[node, sym[start + depth]]
            ok = (node >= 0) & (sym[start + depth] > 0)
            start, node = start[ok], node[ok]
            depth += 1
            if visit is not None:
                visit(start, node)
            hit = self.terminal[node] >= 0
            starts.append(start[hit])
            found.append(self.terminal[node[hit]])
        return (np.concatenate(starts), np.concatenate(found)) if starts else (np.zeros(0, np.int64), np.zeros(0, np.int32))

    def deepest(self, text: np.ndarray, width: int = 512) -> tuple[np.ndarray, int]:
        """Deepest node that spells the text from each position (0 for none), by suffix pointers; and the steps taken.

        For a trie that holds all suffixes of its strings: the failure link of
        a node drops exactly its first character.  A column keeps the node of
        its current position; at a mismatch that node is the position's, and
        the link leads on to the next position without reading anything again.
        """
        n = len(text)
        out, steps = np.zeros(n, np.int32), 0
        sym = np.append(self.symbols(text), 0)
        start = np.arange(0, n, width)
        stop, end, node = np.minimum(start + width, n), start.copy(), np.zeros(len(start), np.int64)
        while len(start):
            steps += len(start)
            symbol = sym[end]
            below = np.where(symbol > 0, self.child[node, symbol], -1)
            down = below >= 0
            out[start[~down]] = node[~down]
            start = start + ~down
            end = np.where(down, end + 1, np.maximum(end, start))
            node = np.where(down, below, self.fail[node])
            live = start < stop
            if not live.all():
                start, stop, end, node = start[live], stop[live], end[live], node[live]
        return out, steps

    def with_prefixes(self, total: np.ndarray) -> np.ndarray:
        """Adds what was counted at each node to all its prefixes, level by level from below."""
        total = total.copy()
        level = np.searchsorted(self.depth, np.arange(int(self.depth.max()) + 2))  # nodes are numbered by depth
        for lo, hi in zip(level[1:-1][::-1], level[2:][::-1]):
            np.add.at(total, self.parent[lo:hi], total[lo:hi])
        return total

    def scan(self, text: np.ndarray, width: int = 512) -> tuple[np.ndarray, np.ndarray]:
        """The same by one pass over failure links; columns of the text advance together.

        Columns overlap by the deepest node, and own the ends of occurrences
        in their core.
        """
        n, halo = len(text), int(self.depth.max())
        if not n:
            return np.zeros(0, np.int64), np.zeros(0, np.int32)
        sym = np.concatenate([np.zeros(halo, np.int64), self.symbols(text), np.zeros(width, np.int64)])
        first = np.arange(0, n, width)
        state = np.zeros(len(first), np.int64)
        starts, found = [], []
        for t in range(halo + width):
            state = self.delta[state, sym[first + t]]
            if t < halo:
                continue
            hot = np.flatnonzero((self.terminal[state] >= 0) | (self.output[state] >= 0))
            node, end = state[hot], first[hot] + t - halo
            while len(node):
                term = self.terminal[node]
                ok = (term >= 0) & (end < n)
                starts.append(end[ok] - self.depth[node[ok]] + 1)
                found.append(term[ok])
                node = self.output[node]
                end, node = end[node >= 0], node[node >= 0]
        return (np.concatenate(starts), np.concatenate(found)) if starts else (np.zeros(0, np.int64), np.zeros(0, np.int32))


# --- band arrays -------------------------------------------------------------


def first_band(room: np.ndarray, tau: int) -> np.ndarray:
    """Distances of the empty remainder to text prefixes of -tau to tau characters: a row for each cell (cell tau + k holds k)."""
    far = FAR if tau < FAR else FARTHER
    k = np.arange(-tau, tau + 1)[:, None]
    return np.where((k >= 0) & (k <= room), k, far).astype(far.dtype)


def next_band(band: np.ndarray, char: np.ndarray, depth: int | np.ndarray, text: np.ndarray, at: np.ndarray, way: int, room: np.ndarray, tau: int, hit: np.ndarray | None = None) -> np.ndarray:
    """Band of the remainder's next character from the band before it.

    Row c of a band at ``depth`` belongs to the text prefix of depth + c - tau
    characters, read from ``at`` in direction ``way``.  Where several bands are
    of one ``hit``, places and room are given for each hit.
    """
    new, far = np.empty_like(band), FAR if tau < FAR else FARTHER
    one, step = far.dtype.type(1), np.empty_like(band[0])
    for c in range(2 * tau + 1):
        j, x = depth + (c - tau), new[c]
        seen = text.take(at + way * (j - 1), mode="clip")
        if char.dtype != seen.dtype:
            seen = np.minimum(seen, np.iinfo(char.dtype).max).astype(char.dtype)
        np.add(band[c], ((seen if hit is None else seen.take(hit)) != char).view(np.int8), out=x)
        if np.min(j, initial=1) < 1:
            x[np.broadcast_to(j < 1, x.shape)] = far
        if c < 2 * tau:
            np.minimum(x, np.add(band[c + 1], one, out=step), out=x)
        if c:
            np.minimum(x, np.add(new[c - 1], one, out=step), out=x)
        np.minimum(x, far, out=x)
        out = (j < 0) | (j > room)
        if out.any():
            x[out if hit is None else out.take(hit)] = far
    return new


def bands(rest: np.ndarray, size: np.ndarray, text: np.ndarray, at: np.ndarray, way: int, room: np.ndarray, bound: np.ndarray, tau: int) -> tuple[np.ndarray, dict]:
    """Last bands of many candidates side by side; a candidate whose band exceeds its bound is dropped.

    Also counts the arrays computed and the candidates that ended early.
    """
    live = np.arange(len(at))
    band = first_band(room, tau)
    out = np.full((len(at), 2 * tau + 1), FAR if tau < FAR else FARTHER, band.dtype)
    work = {"arrays": 0, "stopped": 0}
    depth = 0
    while len(live):
        done = size == depth
        if done.any():
            out[live[done]] = band[:, done].T
            keep = np.flatnonzero(~done)
            live, size, at, room, bound, band = live[keep], size[keep], at[keep], room[keep], bound[keep], band.take(keep, axis=1)
            if not len(live):
                break
        depth += 1
        work["arrays"] += len(live)
        band = next_band(band, rest[live, depth - 1], depth, text, at, way, room, tau)
        ok = np.minimum.reduce(band) <= bound
        if not ok.all():
            keep = np.flatnonzero(ok)
            work["stopped"] += len(live) - len(keep)
            live, size, at, room, bound, band = live[keep], size[keep], at[keep], room[keep], bound[keep], band.take(keep, axis=1)
    return out, work


class Remainders:
    """Distinct remainders of every segment in order, with common-prefix lengths, and their tries in child lists.

    ``first`` tells where the remainders of a segment begin, ``entry`` the
    remainder of each posting; ``order`` lists the postings by remainder, those
    of r in [entry_first[r], entry_first[r + 1]).  A node is a distinct
    (segment, prefix), numbered by depth and then in order, so that the children
    of a node follow one another.
    """

    def __init__(self, segment: np.ndarray, strings: list[str] | tuple[np.ndarray, np.ndarray], segments: int):
        mat, size = strings if isinstance(strings, tuple) else padded(strings)
        n = len(size)
        order = np.lexsort([size] + [mat[:, d] for d in reversed(range(mat.shape[1]))] + [segment]) if n else np.zeros(0, np.int64)
        fresh, lcp = np.ones(n, bool), np.zeros(n, np.int32)
        same = segment[order[1:]] == segment[order[:-1]]
        fresh[1:] = ~same | (size[order[1:]] != size[order[:-1]])
        for d in range(mat.shape[1]):
            column = mat[order, d]
            same &= (column[1:] == column[:-1]) & (column[1:] > 0)
            lcp[1:] += same
        fresh[1:] |= lcp[1:] < size[order[1:]]
        self.order = order.astype(np.int32)
        self.entry_first = np.append(np.flatnonzero(fresh), n).astype(np.int32)
        self.entry = np.empty(n, np.int32)
        self.entry[order] = np.cumsum(fresh) - 1
        chosen = order[fresh]
        self.mat, self.size, self.lcp = mat[chosen], size[chosen].astype(np.int32), np.append(lcp[fresh], np.int32(0))
        self.segment = segment[chosen].astype(np.int32)
        self.first = np.searchsorted(self.segment, np.arange(segments + 1)).astype(np.int32)
        self.next = self.node_char = self.kid_first = self.node_entry = self.node_alone = None

    def lists(self) -> "Remainders":
        """For sorted lists: ``next`` leads to the next remainder that shares less with the one before it."""
        m = len(self.size)
        self.next = np.minimum(np.arange(1, m + 2), m).astype(np.int32)
        while len(late := np.flatnonzero((self.next < m) & (self.lcp[self.next] >= self.lcp) & (self.lcp > 0))):
            self.next[late] = self.next[self.next[late]]
        return self

    def tries(self) -> "Remainders":
        """For subtries: level by level, a new prefix of depth d begins where the common prefix is shorter than d.

        Below a node with a single remainder there are no nodes: ``node_alone``
        tells the remainder, which spells the rest of the path.
        """
        m, segments = len(self.size), len(self.first) - 1
        node_of, total = self.segment.copy(), segments
        chars, parents, ends, alone = [np.zeros(segments, self.mat.dtype)], [], [], []
        live = np.arange(m)  # remainders whose last node is not alone
        for d in range(self.mat.shape[1] + 1):
            if d:
                live = live[self.size[live] >= d]
                # the first of a prefix shares less with the remainder before, whichever that is
                new = self.lcp[live] < d
                rows = live[new]
                parents.append(node_of[rows])
                chars.append(self.mat[rows, d - 1])
                node_of[live] = np.cumsum(new) - 1 + total
                total += len(rows)
            ending = live[self.size[live] == d]
            ends.append((node_of[ending], ending))
            single = np.bincount(node_of[live] - (total - len(chars[-1])), minlength=len(chars[-1]))[node_of[live] - (total - len(chars[-1]))] == 1
            alone.append((node_of[live[single]], live[single]))
            live = live[~single]
        self.node_char = np.concatenate(chars)
        below = np.bincount(np.concatenate(parents), minlength=total) if parents else np.zeros(total, np.int64)
        self.kid_first = (segments + np.append(0, np.cumsum(below))).astype(np.int32)
        self.node_entry, self.node_alone = np.full(total, -1, np.int32), np.full(total, -1, np.int32)
        for out, found in ((self.node_entry, ends), (self.node_alone, alone)):
            for node, entry in found:
                out[node] = entry
        return self

    @property
    def nodes(self) -> int:
        return len(self.node_char)


def _expand(first: np.ndarray, node: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Row of the parent and place of each child in child lists."""
    return _ranges(first[node], first[node + 1])


def _ranges(lo: np.ndarray, hi: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Row of each range and number in it, for the numbers of [lo, hi)."""
    n = (hi - lo).astype(np.int64)
    row = np.repeat(np.arange(len(n)), n)
    place = (lo - (np.cumsum(n) - n)).take(row)
    place += np.arange(len(row))
    return row, place


def bounded(n: np.ndarray, most: int) -> list[np.ndarray]:
    """Groups of consecutive rows that have about ``most`` together, where each has ``n``; one row at least."""
    bins = np.searchsorted(np.cumsum(n), np.arange(most, int(n.sum()), most))
    return [part for part in np.split(np.arange(len(n)), np.unique(bins)) if len(part)]


class _Postings:
    """Postings of the remainders that hits came to the end of: all of them, or the ``wanted`` ones.

    ``wanted`` are sorted keys, the hit times the number of postings plus the
    posting.  They are looked up by hit and remainder, so that postings which
    nobody wants are not looked at, however many share the remainder.
    """

    def __init__(self, rest: Remainders, wanted: np.ndarray | None):
        self.rest, self.wanted = rest, wanted
        if wanted is not None:
            n = max(1, len(rest.order))
            post = wanted % n
            key = wanted // n * len(rest.size) + rest.entry[post]
            by = np.argsort(key, kind="stable")
            self.key, self.post = key[by], post[by]

    def of(self, hit: np.ndarray, entry: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(row, posting)"""
        if self.wanted is None:
            row, place = _expand(self.rest.entry_first, entry)
            return row, self.rest.order[place].astype(np.int64)
        key = hit * len(self.rest.size) + entry
        row, place = _ranges(np.searchsorted(self.key, key), np.searchsorted(self.key, key, side="right"))
        return row, self.post[place]


def subtrie_bands(rest: Remainders, segment: np.ndarray, text: np.ndarray, at: np.ndarray, way: int, room: np.ndarray, tau: int, wanted: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray, np.ndarray, dict]:
    """(hit, posting, band) of all postings within tau, by walking every hit's subtrie level by level.

    A node's band comes from its parent's, so remainders with a common prefix
    share it; nodes whose band exceeds tau are not expanded.  Only ``wanted``
    pairs are returned: sorted keys, the hit times the number of postings plus
    the posting.
    """
    if rest.node_char is None:
        rest.tries()
    hits, posts, out = [np.zeros(0, np.int64)], [np.zeros(0, np.int64)], [first_band(room[:0], tau).T]
    work = {"arrays": 0, "pruned": 0}
    postings = _Postings(rest, wanted)

    def ended(hit: np.ndarray, entry: np.ndarray, band: np.ndarray) -> None:
        row, post = postings.of(hit, entry)
        hits.append(hit[row])
        posts.append(post)
        out.append(band[:, row].T)

    def grown(hit: np.ndarray, char: np.ndarray, band: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        work["arrays"] += len(hit)
        band = next_band(band, char, depth, text, at, way, room, tau, hit)
        ok = np.flatnonzero(np.minimum.reduce(band) <= tau)
        work["pruned"] += len(hit) - len(ok)
        return ok, band.take(ok, axis=1)

    hit, node, band = np.arange(len(at)), segment, first_band(room, tau)
    lone, path, lone_band = hit[:0], hit[:0], band[:, :0]  # hits on the way to a single remainder
    depth = 0
    while len(hit) or len(lone):
        entry, alone = rest.node_entry[node], rest.node_alone[node]
        done = np.flatnonzero((entry >= 0) & (alone < 0))
        if len(done):
            ended(hit[done], entry[done], band[:, done])
        if len(single := np.flatnonzero(alone >= 0)):
            lone, path, lone_band = np.append(lone, hit[single]), np.append(path, alone[single]), np.append(lone_band, band[:, single], axis=1)
        whole = rest.size[path] == depth
        if whole.any():
            ended(lone[whole], path[whole], lone_band[:, whole])
            lone, path, lone_band = lone[~whole], path[~whole], lone_band[:, ~whole]
        row, kid = _expand(rest.kid_first, node)
        hit, depth = hit.take(row), depth + 1
        if len(hit):
            ok, band = grown(hit, rest.node_char.take(kid), band.take(row, axis=1))
            hit, node = hit.take(ok), kid.take(ok)
        else:
            node, band = kid, band[:, :0]
        if len(lone):
            ok, lone_band = grown(lone, rest.mat[path, depth - 1], lone_band)
            lone, path = lone[ok], path[ok]
    return np.concatenate(hits), np.concatenate(posts), np.concatenate(out), work


def shared_bands(rest: Remainders, segment: np.ndarray, text: np.ndarray, at: np.ndarray, way: int, room: np.ndarray, tau: int, wanted: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray, np.ndarray, dict]:
    """The same on sorted lists: a stack of bands restarts at the common prefix with the remainder before.

    All hits step through their lists together, each at its own place; no tree
    is stored, only one stack of bands for each hit.  Remainders that begin with
    a prefix whose band exceeded tau are passed over together.
    """
    if rest.next is None:
        rest.lists()
    hits, posts, out = [np.zeros(0, np.int64)], [np.zeros(0, np.int64)], [first_band(room[:0], tau).T]
    work = {"arrays": 0, "pruned": 0}
    postings = _Postings(rest, wanted)
    height = rest.mat.shape[1] + 1
    most = max(1, STACK // (height * (2 * tau + 1)))

    def ended(hit: np.ndarray, entry: np.ndarray, band: np.ndarray) -> None:
        row, post = postings.of(hit, entry)
        hits.append(hit[row])
        posts.append(post)
        out.append(band[:, row].T)

    for lo in range(0, len(at), most):
        own = np.arange(lo, min(lo + most, len(at)))
        stack = np.empty((2 * tau + 1, len(own) * height), out[0].dtype)
        base = np.arange(len(own)) * height  # the bands of a hit follow one another by depth
        stack[:, base] = first_band(room[own], tau)
        here, last = rest.first[segment[own]], rest.first[segment[own] + 1]
        live = here < last
        own, base, here, last = own[live], base[live], here[live], last[live]
        # only the first remainder of a list can be empty
        top = np.zeros(len(own), np.int32)  # depth down to which the stack holds bands of the current path
        empty = rest.size[here] == 0
        ended(own[empty], here[empty], stack[:, base[empty]])
        here = here + empty
        own, base, here, last, top = (x[here < last] for x in (own, base, here, last, top))
        start, space, size = at[own], room[own], rest.size[here]
        while len(own):
            work["arrays"] += len(own)
            place = base + top
            band = next_band(stack.take(place, axis=1), rest.mat[here, top], top + 1, text, start, way, space, tau)
            ok = np.minimum.reduce(band) <= tau
            stack[:, place[ok] + 1] = band[:, ok]
            top = top + ok
            work["pruned"] += len(own) - int(ok.sum())
            whole = ok & (top == size)
            if whole.any():
                ended(own[whole], here[whole], band[:, whole])
            turn = np.flatnonzero(~ok | whole)
            if not len(turn):
                continue
            # the next remainder that does not begin with what was pruned
            to, depth = here[turn] + 1, top[turn]
            while len(far := np.flatnonzero(rest.lcp[to] > depth)):
                to[far] = rest.next[to[far]]
            here[turn], top[turn] = to, rest.lcp[to]
            over = to >= last[turn]
            if over.any():
                live = np.ones(len(own), bool)
                live[turn[over]] = False
                own, base, here, last, top, start, space, size = (x[live] for x in (own, base, here, last, top, start, space, size))
                size = rest.size[here]
            else:
                size[turn] = rest.size[to]
    return np.concatenate(hits), np.concatenate(posts), np.concatenate(out), work


def combined(left: np.ndarray, right: np.ndarray, tau: int, bucketed: bool = True) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """(row, left shift, right shift, distance) of all pairs of cells whose sum is at most tau.

    Bucketed, a left cell meets only right cells of the distances that fit;
    otherwise all pairs are formed first.
    """
    width = 2 * tau + 1
    if not bucketed:
        sums = left[:, :, None].astype(np.int16) + right[:, None, :]
        row, i, j = np.nonzero(sums <= tau)
        return row, i - tau, j - tau, sums[row, i, j]
    rows, ls, rs, ds = [], [], [], []
    by_distance = [np.nonzero(right == d) for d in range(tau + 1)]
    for d, (r_row, r_cell) in enumerate(by_distance):
        if not len(r_row):
            continue
        fits = left[r_row] <= tau - d
        k, cell = np.nonzero(fits)
        rows.append(r_row[k])
        ls.append(cell - tau)
        rs.append(r_cell[k] - tau)
        ds.append(left[r_row[k], cell] + d)
    del width
    if not rows:
        none = np.zeros(0, np.int64)
        return none, none, none, none
    return tuple(np.concatenate(x) for x in (rows, ls, rs, ds))


# --- best split ----------------------------------------------------------------


def even_cuts(length: int, tau: int) -> list[int]:
    base, more = divmod(length, tau + 1)
    out, at = [], 0
    for i in range(tau + 1):
        at += base + (i < more)
        out.append(at)
    return out


def row_bounds(weight, length: int, tau: int, most: float) -> tuple[list[int], list[int]]:
    """Least and largest end of the i-th piece when no piece may weigh more than ``most``.

    ``weight(a, b)`` is the weight of characters a+1 to b; longer never weighs more.
    """
    pieces = tau + 1
    least, largest = [0] * (pieces + 1), [length] * (pieces + 1)
    for i in range(1, pieces + 1):
        j = least[i - 1] + 1
        while j < length and weight(least[i - 1], j) > most:
            j += 1
        least[i] = j
    for i in range(pieces - 1, 0, -1):
        k = largest[i + 1] - 1
        while k > 0 and weight(k, largest[i + 1]) > most:
            k -= 1
        largest[i] = k
    return least, largest


def best_split(weight, length: int, tau: int, method: str = "pruned") -> tuple[float, list[int], int]:
    """(weight, ends of the pieces, inner steps) of the lightest split into tau + 1 pieces.

    ``plain`` fills all columns; ``length`` leaves out columns that leave too
    few characters for the rest; ``bounds`` takes the even split's weight as a
    limit for row bounds; ``bounds+last`` also skips last pieces above it;
    ``pruned`` uses that rows never rise, so that the entry before bounds the
    next one and the scan starts where the row above has come down to it.
    """
    pieces, inf = tau + 1, float("inf")
    cuts = even_cuts(length, tau)
    even = sum(weight(a, b) for a, b in zip([0, *cuts], cuts))
    bounded = method in ("bounds", "bounds+last", "pruned")
    least, largest = row_bounds(weight, length, tau, even) if bounded else ([0] * (pieces + 1), [length] * (pieces + 1))
    before, steps, choice = [inf] * (length + 1), 0, []
    before[0] = 0
    for i in range(1, pieces + 1):
        lo, hi = (1, length) if method == "plain" else (i, length - (pieces - i))
        if bounded:
            lo, hi = max(lo, least[i]), min(hi, largest[i])
        row, arg = [inf] * (length + 1), [-1] * (length + 1)
        start = max(i - 1, least[i - 1]) if bounded else i - 1
        for j in range(lo, hi + 1):
            top = j - 1
            best, at = inf, -1
            if method == "pruned" and j > lo and arg[j - 1] >= 0:
                at = arg[j - 1]
                best = before[at] + weight(at, j)
                steps += 1
                while start < top and before[start] > best:
                    start += 1
            for k in range(start, top + 1):
                if before[k] == inf or k == at:
                    continue
                steps += 1
                w = weight(k, j)
                if method in ("bounds+last", "pruned") and w > (min(even, best) if best < inf else even):
                    break
                if before[k] + w < best or (before[k] + w == best and (at < 0 or k < at)):
                    best, at = before[k] + w, k
            if bounded and best > even:
                best, at = inf, -1
            row[j], arg[j] = best, at
        choice.append(arg)
        before = row
    ends, j = [], length
    for arg in reversed(choice):
        ends.append(j)
        j = arg[j]
    return before[length], ends[::-1], steps
