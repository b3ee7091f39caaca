"""Scoring texts by an n-gram language model that is trained on part of them.

Texts are lower-cased (A-Z) and split at white space; one end token closes each.
Blocks of documents send the distinct n-grams of their texts, with counts from
the training texts, to shards by the first word; all words are counted first, and
those that head a large part of all n-grams are spread over several shards by
their second word.  A shard builds an Elias-Fano trie of the training n-grams in
mapped memory, looks up what the blocks asked, and sends the codes back in the
order of the question, to the blocks that asked.  So there are at most as many
messages as block and shard have n-grams in common, and never more than n-grams.

Probabilities are interpolated with a fixed smoothing mass per level:
P(w|h) = c(hw)/(c(h)+mu) + mu/(c(h)+mu) * P(w|shorter h), down to add-one word
probabilities.  Both terms of a level are 8-bit codes in the trie.

Null and empty texts consist of the end token.  With nothing to learn from,
every token has probability one.  Repeated rows get equal scores and train as
often as they occur.  Extra columns are ignored.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from dictspan.llm.blocks import block_words, dealt, narrow, tidied, unpacked, widened
from dictspan.llm.common import crc_mod, cut, mixed, ranked_unique, table
from dictspan.llm.ngram_trie import DECODED, NgramTrie

ORDER = 3
#: Smoothing masses of the contexts of one and of two words.
MU = (1000.0, 20.0)
#: Bits of a word's key among the successors of one and of two words (whole bytes).  A word that
#: never followed a context is mistaken for one of its m successors with probability m / 2**bits.
KEY_BITS = (32, 24)
END = np.uint64(0x1D8AF066A5C0F2C3)
#: Text of a block, and entries of a shard; both bound what a worker holds.
BLOCK_BYTES, SHARD_ENTRIES = 9 << 20, 1_000_000
_SENT = "shard int, blk int, data array<binary>"
_BACK = "blk int, shard int, data array<binary>"
_SCHEMA = "id long, held_out boolean, n_tokens long, n_known long, train_tokens long, base_score double, score double"


def tokens(block: pa.Table) -> tuple[np.ndarray, np.ndarray]:
    """(hash, row) of all tokens of a block, each row closed by the end token."""
    h, rows, counts = block_words(block, lower=True)
    n = len(counts)
    out, where = np.full(len(h) + n, END, np.uint64), np.repeat(np.arange(n, dtype=np.int32), counts + 1)
    out[np.arange(len(h)) + rows] = h
    return out, where


class Grams:
    """Distinct n-grams of a block as a trie of arrays, dealt to shards."""

    def __init__(self, h: np.ndarray, rows: np.ndarray, train: np.ndarray, order: int, shards: int, hot: dict[int, int]):
        key = (mixed(h) >> np.uint64(32)).astype(np.uint32)
        self.words, ids = ranked_unique(h)
        self.counts = [np.bincount(ids, train, len(self.words)).astype(np.uint32)]
        self.parents, self.keys, self.back = [], [], [ids]
        above = ids
        for k in range(1, order):
            m = max(0, len(h) - k)
            at = np.flatnonzero(rows[:m] == rows[k:])
            last = key[at + k] >> np.uint32(32 - KEY_BITS[k - 1])
            comp, back = np.unique(above[at].astype(np.uint64) << np.uint64(32) | last, return_inverse=True)
            self.parents.append((comp >> np.uint64(32)).astype(np.int32))
            self.keys.append((comp & np.uint64(0xFFFFFFFF)).astype(np.uint32))
            self.counts.append(np.bincount(back, train[at], len(comp)).astype(np.uint32))
            above = np.full(len(h), -1, np.int32)  # n-gram that begins at a token
            above[at] = back
            self.back.append(above)
            del comp, back, at, last
        del key
        # shards of the words, and of the n-grams by their second word
        home = ((self.words >> np.uint64(32)) * np.uint64(shards) >> np.uint64(32)).astype(np.int64)
        spread = np.ones(len(self.words), np.int64)
        if hot:
            names = np.array(sorted(hot), np.uint64)
            at = np.searchsorted(names, self.words).clip(max=len(names) - 1)
            yes = names[at] == self.words
            spread[yes] = np.array([hot[int(x)] for x in names])[at[yes]]
        node = np.repeat(np.arange(len(self.words)), spread)
        turn = np.arange(len(node)) - np.repeat(np.cumsum(spread) - spread, spread)
        shard = (home[node] + turn) % shards
        by = np.argsort(shard << 40 | node)
        self.inst_shard, self.inst_node = shard[by], node[by]
        self.inst_edges = np.searchsorted(self.inst_shard, np.arange(shards + 1))
        self.orders, self.edges, self.inst_parent = [], [], []
        up, code = None, self.inst_shard << 40 | self.inst_node
        for k in range(1, order):
            p = self.parents[k - 1]
            if k == 1:
                turn = (self.keys[0].astype(np.int64) * spread[p]) >> KEY_BITS[0]
                s = ((home[p] + turn) % shards).astype(np.int32)
                del turn
            else:
                s = up[p]
            by = np.argsort(s, kind="stable").astype(np.int32)
            self.orders.append(by)
            self.edges.append(np.searchsorted(s[by], np.arange(shards + 1)))
            if k == 1:
                self.inst_parent.append(np.searchsorted(code, s[by].astype(np.int64) << 40 | p[by]).astype(np.int32))
            else:
                place = np.empty(len(up), np.int32)
                place[self.orders[-2]] = np.arange(len(up))
                self.inst_parent.append(place[p[by]])
            up = s

    def message(self, s: int) -> list[bytes]:
        """What a shard needs: words and their counts; then children, keys and counts by level."""
        a, b = self.inst_edges[s], self.inst_edges[s + 1]
        nodes = self.inst_node[a:b]
        out = [narrow(self.words[nodes], 64), narrow(self.counts[0][nodes].astype(np.uint64), 32)]
        for by, edges, parent, keys, counts, bits in zip(self.orders, self.edges, self.inst_parent, self.keys, self.counts[1:], KEY_BITS):
            lo, hi = edges[s], edges[s + 1]
            children = np.bincount(parent[lo:hi] - a, minlength=b - a)
            out += [narrow(children.astype(np.uint64), 32), narrow(keys[by[lo:hi]].astype(np.uint64), bits), narrow(counts[by[lo:hi]].astype(np.uint64), 32)]
            a, b = lo, hi
        return out


def answer(sent: pa.Table, order: int, mu: tuple[float, ...]) -> pa.Table:
    """The shard side: merge the messages, build the trie, look everything up, answer the blocks that asked."""
    shard = sent.column("shard")[0].as_py()
    who = sent.column("blk").to_pylist()
    parts = sent.column("data").to_pylist()
    words = [widened(p[0], 64) for p in parts]
    cuts = [np.cumsum([len(w) for w in words])]
    keys, back = ranked_unique(np.concatenate(words))
    counts = [np.bincount(back, np.concatenate([widened(p[1], 32) for p in parts]), len(keys)).astype(np.uint64)]
    inverse, asked = [back], []
    for k in range(1, order):
        children = np.concatenate([widened(p[3 * k - 1], 32) for p in parts]).astype(np.int64)
        key = [widened(p[3 * k], KEY_BITS[k - 1]) for p in parts]
        cuts.append(np.cumsum([len(x) for x in key]))
        comp, back = np.unique(np.repeat(inverse[-1], children).astype(np.uint64) << np.uint64(32) | np.concatenate(key), return_inverse=True)
        counts.append(np.bincount(back, np.concatenate([widened(p[3 * k + 1], 32) for p in parts]), len(comp)).astype(np.uint64))
        asked.append(((comp >> np.uint64(32)).astype(np.int64), comp & np.uint64(0xFFFFFFFF)))
        inverse.append(back)
    known, renumber, deeper = counts[0] > 0, np.cumsum(counts[0] > 0) - 1, []
    for (parent, key), count in zip(asked, counts[1:]):
        ok = count > 0
        deeper.append((renumber[parent[ok]], key[ok], count[ok]))
        renumber = np.cumsum(ok) - 1
    trie = NgramTrie.mapped(keys[known], counts[0][known], deeper, mu)
    nodes = trie.lookup(keys, asked)
    pick = lambda x, node: np.where(node >= 0, x[node.clip(0)], 0) if len(x) else np.zeros(len(node), x.dtype)
    one = trie.levels[0]
    codes = [[pick(one["counts"], nodes[0])] + ([pick(one["backoff"], nodes[0])] if order > 1 else [])]
    for level, node in zip(trie.levels[1:], nodes[1:]):
        codes.append([pick(level["probs"], node)] + ([pick(level["backoff"], node)] if "backoff" in level else []))
    rows = {b: [] for b in who}
    for level, back, cut_ in zip(codes, inverse, cuts):
        for x in level:
            for b, part in zip(who, np.split(x[back], cut_[:-1])):
                rows[b].append(narrow(part, 64) if part.dtype == np.uint64 else part.astype(np.uint8).tobytes())
    return pa.table({"blk": pa.array(list(rows), pa.int32()), "shard": pa.array([shard] * len(rows), pa.int32()), "data": pa.array(list(rows.values()), pa.list_(pa.binary()))})


class Model:
    """Settings that blocks and shards share."""

    def __init__(self, order: int, mu: tuple[float, ...], shards: int, hot: dict[int, int], train_tokens: int, train_words: int):
        self.order, self.mu, self.shards, self.hot = order, mu, shards, hot
        self.train_tokens, self.train_words = train_tokens, train_words

    def grams(self, block: pa.Table) -> tuple[Grams, np.ndarray, np.ndarray, np.ndarray]:
        h, rows = tokens(block)
        held = block.column("held").combine_chunks().fill_null(False).to_numpy(zero_copy_only=False).astype(bool)
        return Grams(h, rows, (~held)[rows].astype(np.float32), self.order, self.shards, self.hot), h, rows, held

    def send(self, packed: pa.Table) -> pa.Table:
        block = unpacked(packed)
        g, *_ = self.grams(block)
        used = [s for s in range(self.shards) if g.inst_edges[s] < g.inst_edges[s + 1]]
        blk = block.column("blk")[0].as_py()
        return pa.table({"shard": pa.array(used, pa.int32()), "blk": pa.array([blk] * len(used), pa.int32()), "data": pa.array([g.message(s) for s in used], pa.list_(pa.binary()))})

    def answer(self, sent: pa.Table) -> pa.Table:
        return answer(sent, self.order, self.mu)

    def finish(self, key, packed: pa.Table, got: pa.Table) -> pa.Table:
        block = unpacked(packed)
        fields = ["id", "held_out", "n_tokens", "n_known", "train_tokens", "base_score", "score"]
        if not block.num_rows:
            return pa.table({k: pa.array([], t) for k, t in zip(fields, (pa.int64(), pa.bool_(), *[pa.int64()] * 3, *[pa.float64()] * 2))})
        g, h, rows, held = self.grams(block)
        n, v = self.train_tokens, self.train_words
        word_count = np.zeros(len(g.words), np.uint64)
        backs, probs = [np.zeros(len(g.words), np.uint8)], []
        for k in range(1, self.order):
            probs.append(np.zeros(len(g.keys[k - 1]), np.uint8))
            backs.append(np.zeros(len(g.keys[k - 1]), np.uint8))
        for s, data in zip(got.column("shard").to_pylist(), got.column("data").to_pylist()):
            if not data:
                continue
            nodes = g.inst_node[g.inst_edges[s] : g.inst_edges[s + 1]]
            word_count[nodes] = widened(data[0], 64)
            i = 1
            if self.order > 1:
                backs[0][nodes] = np.frombuffer(data[1], np.uint8)
                i = 2
            for k in range(1, self.order):
                at = g.orders[k - 1][g.edges[k - 1][s] : g.edges[k - 1][s + 1]]
                probs[k - 1][at] = np.frombuffer(data[i], np.uint8)
                i += 1
                if k < self.order - 1:
                    backs[k][at] = np.frombuffer(data[i], np.uint8)
                    i += 1
        c = word_count[g.back[0]].astype(np.float64)
        p = (c + 1) / (n + v + 1)
        base = np.log10(p)
        for k in range(1, self.order):
            m = len(h) - k
            begin = np.flatnonzero(g.back[k][: max(0, m)] >= 0)
            context = g.back[k - 1][begin]
            weight = DECODED[backs[k - 1][context]]
            weight[backs[k - 1][context] == 0] = 1.0  # a context never seen backs off whole
            mass = DECODED[probs[k - 1][g.back[k][begin]]]
            p[begin + k] = np.minimum(mass + weight * p[begin + k], 1.0)
        size = block.num_rows
        sums = lambda x: np.bincount(rows, x, size)
        arrays = [block.column("id").cast(pa.int64()), pa.array(held), pa.array(np.bincount(rows, minlength=size).astype(np.int64)), pa.array(sums(c > 0).astype(np.int64)), pa.array(np.full(size, n, np.int64)), pa.array(sums(base)), pa.array(sums(np.log10(p)))]
        return pa.table(arrays, fields)


def word_counts(docs: DataFrame) -> DataFrame:
    """(word, n): hash of each token of the rows not held out, and how often it occurs."""

    def count(batches):
        for b in batches:
            found = pa.array(tokens(pa.Table.from_batches([b]))[0]).value_counts()
            yield pa.RecordBatch.from_arrays([found.field(0).view(pa.int64()), found.field(1)], ["word", "n"])

    return docs.select("text").mapInArrow(count, "word long, n long").groupBy("word").agg(F.sum("n").alias("n"))


def score_texts(docs: DataFrame, held, id_col: str = "doc_id", text_col: str = "text", order: int = ORDER, mu: tuple[float, ...] = MU) -> DataFrame:
    """Scores of all rows; rows for which the column ``held`` is true are not learnt from."""
    blocks, _, total = dealt(docs, id_col, text_col, held, BLOCK_BYTES)
    shards = max(1, -(-(total // 5) // SHARD_ENTRIES))
    learnt = docs.where(~F.coalesce(held, F.lit(False)))
    counts = cut(word_counts(learnt.select(F.col(text_col).alias("text"))))
    n, words = counts.agg(F.sum("n"), F.count("*")).first()
    hot = {}
    if shards > 1:  # at most 4 * shards words have such a share
        hot = {r.word % 2**64: min(shards, int(4 * r.n / n * shards) + 1) for r in counts.where(F.col("n") * (4 * shards) > n).collect()}
    model = Model(order, mu, shards, hot, n or 0, words or 0)
    sent = blocks.groupBy("blk").applyInArrow(lambda packed: tidied(model.send, packed), _SENT)
    back = sent.groupBy("shard").applyInArrow(lambda sent: tidied(model.answer, sent), _BACK)
    return blocks.groupBy("blk").cogroup(back.groupBy("blk")).applyInArrow(lambda key, packed, got: tidied(model.finish, key, packed, got), _SCHEMA)


def op8_lm_score(spark: SparkSession, sf_dir: str) -> DataFrame:
    return score_texts(table(spark, sf_dir, "documents"), crc_mod("doc_id", 7) == 2).withColumnRenamed("id", "doc_id")
