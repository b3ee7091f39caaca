import itertools
import random
import time
import tracemalloc

import numpy as np
import pytest

from dictspan.functions import kernels as K
from tests.reference import distance


def word(rng, letters, lo, hi):
    return "".join(rng.choice(letters) for _ in range(rng.randint(lo, hi)))


def test_automaton_finds_every_occurrence():
    rng = random.Random(1)
    for _ in range(150):
        strings = list({word(rng, "abc", 1, 5) for _ in range(rng.randint(1, 8))})
        text = word(rng, "abcd", 0, 60)
        a = K.SegmentAutomaton.build(strings)
        want = sorted((i, k) for k, s in enumerate(strings) for i in range(len(text)) if text.startswith(s, i))
        assert sorted(zip(*(x.tolist() for x in a.walk(K.codes(text))))) == want
        assert sorted(zip(*(x.tolist() for x in a.scan(K.codes(text), 7)))) == want


def test_prefix_suffix_and_inner_terminals():
    a = K.SegmentAutomaton.build(["ab", "abc", "bc", "b"])
    start, term = a.scan(K.codes("abc"))
    assert sorted(zip(start.tolist(), term.tolist())) == [(0, 0), (0, 1), (1, 2), (1, 3)]


def test_bands_hold_exact_distances_up_to_tau():
    rng = random.Random(2)
    for _ in range(200):
        tau, rest, text = rng.randint(0, 3), word(rng, "ab", 0, 6), word(rng, "ab", 0, 9)
        mat, size = K.padded([rest], 1)
        band, _ = K.bands(mat, size, np.append(K.codes(text), 0).astype(np.uint32), np.array([0]), 1, np.array([len(text)]), np.array([tau]), tau)
        for c in range(2 * tau + 1):
            j = len(rest) + c - tau
            d = distance(rest, text[:j]) if 0 <= j <= len(text) else tau + 1
            assert min(int(band[0, c]), tau + 1) == min(d, tau + 1)


def test_subtries_and_sorted_lists_agree_with_single_extension():
    rng = random.Random(3)
    for _ in range(80):
        tau, n = rng.randint(0, 3), rng.randint(1, 10)
        strings = [word(rng, "ab", 0, 5) for _ in range(n)]
        segment = np.sort(np.array([rng.randrange(3) for _ in strings]))
        rest, text = K.Remainders(segment, strings, 3), K.codes(word(rng, "ab", 20, 20))
        hit, at = np.array([rng.randrange(3) for _ in range(5)]), np.array([rng.randrange(20) for _ in range(5)])
        for way in (1, -1):
            room = (20 - at) if way == 1 else at + 1
            flat = lambda r: sorted((h, p, tuple(x)) for h, p, x in zip(r[0].tolist(), r[1].tolist(), np.minimum(r[2], tau + 1).tolist()) if min(x) <= tau)
            want = []
            for h, p in itertools.product(range(5), range(n)):
                if segment[p] == hit[h]:
                    mat, size = K.padded([strings[p]], 1)
                    band, _ = K.bands(mat, size, text, at[h : h + 1], way, room[h : h + 1], np.array([tau]), tau)
                    if band.min() <= tau:
                        want.append((h, p, tuple(np.minimum(band[0], tau + 1).tolist())))
            assert flat(K.subtrie_bands(rest, hit, text, at, way, room, tau)) == sorted(want)
            assert flat(K.shared_bands(rest, hit, text, at, way, room, tau)) == sorted(want)


@pytest.mark.parametrize("method", ["plain", "length", "bounds", "bounds+last", "pruned"])
def test_best_split_is_optimal(method):
    rng = random.Random(4)
    for _ in range(150):
        n = rng.randint(3, 10)
        tau = rng.randint(0, min(3, n - 1))
        entity, text = word(rng, "ab", n, n), word(rng, "ab", 30, 30)
        weight = lambda a, b: sum(text.startswith(entity[a:b], i) for i in range(len(text)))
        best = min(sum(weight(x, y) for x, y in zip((0, *c), (*c, n))) for c in itertools.combinations(range(1, n), tau))
        total, ends, _ = K.best_split(weight, n, tau, method)
        assert total == best == sum(weight(x, y) for x, y in zip([0, *ends], ends)) and len(ends) == tau + 1


def test_pruning_saves_steps():
    text = "abracadabra" * 20
    entity = "abracadabrac" * 3
    weight = lambda a, b: sum(text.startswith(entity[a:b], i) for i in range(len(text)))
    steps = [K.best_split(weight, len(entity), 4, m)[2] for m in ("plain", "length", "bounds", "pruned")]
    assert steps[0] > steps[1] > steps[2] >= steps[3]


def test_unbucketed_combination_is_the_same():
    rng = np.random.default_rng(5)
    left, right = rng.integers(0, 6, (50, 5)), rng.integers(0, 6, (50, 5))
    a, b = ([x.tolist() for x in K.combined(left, right, 2, k)] for k in (True, False))
    assert sorted(zip(*a)) == sorted(zip(*b))


def test_suffix_pointers_find_the_deepest_nodes():
    rng = np.random.default_rng(9)
    for longest in (3, 5):
        words = {"".join(rng.choice(list("abc"), rng.integers(2, 9))) for _ in range(12)}
        tails = sorted({w[i : i + longest] for w in words for i in range(len(w))})
        trie = K.SegmentAutomaton.build(tails)
        held = {t[:k] for t in tails for k in range(1, len(t) + 1)}
        text = "".join(rng.choice(list("abcd"), 700))
        node, steps = trie.deepest(K.codes(text), width=64)
        want = [max((k for k in range(1, longest + 1) if text[i : i + k] in held and i + k <= len(text)), default=0) for i in range(len(text))]
        assert trie.depth[node].tolist() == want
        restart = sum(d + 1 for d in want)
        assert len(text) <= steps < restart
        total = trie.with_prefixes(np.bincount(node, minlength=len(trie.parent)))
        starts = np.zeros(len(trie.parent), np.int64)
        trie.walk(K.codes(text), lambda start, at: np.add.at(starts, at, 1))
        assert total[1:].tolist() == starts[1:].tolist()


def test_extension_without_hits_is_empty():
    rest, none = K.Remainders(np.array([0]), ["ab"], 1), np.zeros(0, np.int64)
    for run in (K.subtrie_bands, K.shared_bands):
        hit, post, band, work = run(rest, none, K.codes("ab"), none, 1, none, 2)
        assert len(hit) == len(post) == 0 and band.shape == (0, 5) and work == {"arrays": 0, "pruned": 0}


def test_a_piece_of_all_entities_expands_only_live_pairs():
    n, hits = 2000, 400
    rest = K.Remainders(np.zeros(n, np.int64), [""] * n, 1)
    at, wanted = np.zeros(hits, np.int64), np.arange(hits) * n + 7
    for run in (K.subtrie_bands, K.shared_bands):
        tracemalloc.start()
        hit, post, band, _ = run(rest, at, K.codes("ab"), at, 1, at + 2, 1, wanted)
        peak = tracemalloc.get_traced_memory()[1]
        tracemalloc.stop()
        assert hit.tolist() == list(range(hits)) and set(post.tolist()) == {7} and band.min() == 0
        assert peak < 14 << 20  # all pairs and their bands would take 17 MB


def test_groups_are_bounded():
    parts = K.bounded(np.array([5, 5, 90, 1, 1, 1]), 10)
    assert np.concatenate(parts).tolist() == list(range(6)) and max(map(len, parts)) < 5


def test_long_lists_are_passed_over_where_a_prefix_is_pruned():
    n, hits = 300_000, 50
    rest = K.Remainders(np.zeros(n, np.int64), [f"{i:09d}" for i in range(n)], 1)
    text, at, none = K.codes("000123456 "), np.zeros(hits, np.int64), np.zeros(hits, np.int64)
    found = []
    for run in (K.subtrie_bands, K.shared_bands):
        began = time.process_time()
        hit, post, band, work = run(rest, none, text, at, 1, at + len(text), 1)
        assert time.process_time() - began < 2  # one step for each remainder took 4.4 s, this 0.2 s
        found.append((sorted(zip(hit.tolist(), post.tolist(), map(tuple, band.tolist()))), work))
    assert found[0] == found[1] and (0, 123456) in {f[:2] for f in found[0][0]}


def test_bands_of_wide_bounds_and_high_codes():
    rng = random.Random(6)
    for tau, letters in ((101, "ab"), (2, "aþÿĀ"), (2, "aþ\U0001f600")):
        strings, text = [word(rng, letters, 0, 6) for _ in range(8)], K.codes(word(rng, "aþÿĀ￾\U0001f600b", 20, 20))
        mat, size = K.padded(strings, 1)
        rest, none, at = K.Remainders(np.zeros(8, np.int64), (K.narrow(mat), size), 1), np.zeros(3, np.int64), np.array([0, 4, 9])
        sub, lists = (sorted(zip(r[0].tolist(), r[1].tolist(), map(tuple, r[2].tolist()))) for r in (f(rest, none, text, at, 1, 20 - at, tau) for f in (K.subtrie_bands, K.shared_bands)))
        plain = [(h, p, tuple(K.bands(mat[[p]], size[[p]], text, at[[h]], 1, 20 - at[[h]], np.array([tau]), tau)[0][0].tolist())) for h in range(3) for p in range(8)]
        assert sub == lists == [r for r in plain if min(r[2]) <= tau]
