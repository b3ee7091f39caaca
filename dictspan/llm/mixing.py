"""Mixing sources to target weights by a min-cost flow.

Documents are summed by membership pattern (the set of sources they belong
to).  A flow network routes each pattern's words to source quotas; the first
copy of a pattern's words is free, every further copy costs more, so the flow
repeats no more than the quotas force.  Only pattern totals reach the driver.
Documents are then selected by a seeded hash of id and text: whole copies for
all documents of a pattern, and one more copy for those whose hash is under the
pattern's cut.  ``LEVELS`` passes of bucket sums find the cut (at most
``BUCKETS`` sums of a pattern meet in one task); in the last bucket the hashes
themselves are summed, and of equal rows at the cut as many are taken as fit.

The flow runs on the driver: at most ``PATTERNS`` distinct patterns are allowed,
and patterns that share no source, directly or through others, are solved apart.
Null or empty texts have size 0 and are taken 0 times their size.  A null
source is a source of its own, the last.  An empty table gives an empty mix.
Repeated rows count as often as they occur, also without an id; rows that share
only the id are decided apart.  Extra columns are ignored.
"""

from __future__ import annotations

from collections import deque
from fractions import Fraction

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from dictspan.llm.common import cut, table

WORD = "[^\\x20\\x09-\\x0D]+"
#: Buckets of each selection pass, and passes; together they use 24 bits of the hash.
BUCKETS, LEVELS = 256, 3
#: Patterns that may reach the driver, and rows that may be broadcast.
PATTERNS, BROADCAST_ROWS = 200_000, 20_000
#: Equal rows that are written out together.
EQUAL = 50_000


def water_fill(sizes: list[int], weights: list[int], total: Fraction, repeats: int) -> list[Fraction]:
    """Shares of ``total`` by weight, none above ``repeats`` times its size; the excess is shared again."""
    out, left, rest = [Fraction(0)] * len(sizes), list(range(len(sizes))), Fraction(total)
    while left and rest > 0:
        unit = rest / sum(weights[i] for i in left)
        full = [i for i in left if unit * weights[i] >= repeats * sizes[i]]
        if not full:
            for i in left:
                out[i] = unit * weights[i]
            break
        for i in full:
            out[i] = Fraction(repeats * sizes[i])
            rest -= out[i]
        left = [i for i in left if i not in set(full)]
    return out


def min_cost_flow(sizes: list[int], members: list[list[int]], quotas: list[int], repeats: int) -> list[dict[int, int]]:
    """Words of each pattern routed to each source: the largest flow, of least repetition cost.

    The k-th copy of a pattern's words costs k-1 a word.  Cheapest augmenting
    paths one after another; path lengths are small integers.
    """
    p, q = len(sizes), len(quotas)
    source, sink, arcs, heads = 0, p + q + 1, [[] for _ in range(p + q + 2)], []

    def arc(a: int, b: int, room: int, cost: int) -> int:
        arcs[a].append(len(heads))
        heads.append([b, room, cost])
        arcs[b].append(len(heads))
        heads.append([a, 0, -cost])
        return len(heads) - 2

    route = []
    for i, n in enumerate(sizes):
        for k in range(repeats):
            arc(source, 1 + i, n, k)
        route.append({j: arc(1 + i, 1 + p + j, n * repeats, 0) for j in members[i]})
    for j, n in enumerate(quotas):
        arc(1 + p + j, sink, n, 0)
    while True:
        dist, via, queue, queued = {source: 0}, {}, deque([source]), {source}
        while queue:
            a = queue.popleft()
            queued.discard(a)
            for e in arcs[a]:
                b, room, cost = heads[e]
                if room > 0 and dist[a] + cost < dist.get(b, 1 << 60):
                    dist[b], via[b] = dist[a] + cost, e
                    if b not in queued:
                        queued.add(b)
                        queue.append(b)
        if sink not in dist:
            break
        path, b = [], sink
        while b != source:
            path.append(via[b])
            b = heads[via[b] ^ 1][0]
        push = min(heads[e][1] for e in path)
        for e in path:
            heads[e][1] -= push
            heads[e ^ 1][1] += push
    return [{j: heads[e ^ 1][1] for j, e in r.items()} for r in route]


def flow_by_parts(sizes: list[int], members: list[list[int]], quotas: list[int], repeats: int) -> list[dict[int, int]]:
    """`min_cost_flow` for each group of patterns that are connected by sources."""
    up = list(range(len(quotas)))

    def top(j: int) -> int:
        while up[j] != j:
            up[j] = up[up[j]]
            j = up[j]
        return j

    for x in members:
        for j in x[1:]:
            up[top(j)] = top(x[0])
    groups: dict[int, list[int]] = {}
    for i, x in enumerate(members):
        groups.setdefault(top(x[0]), []).append(i)
    out: list[dict[int, int]] = [{} for _ in sizes]
    for rows in groups.values():
        own = sorted({j for i in rows for j in members[i]})
        number = {j: k for k, j in enumerate(own)}
        routed = min_cost_flow([sizes[i] for i in rows], [[number[j] for j in members[i]] for i in rows], [quotas[j] for j in own], repeats)
        for i, r in zip(rows, routed):
            out[i] = {own[k]: n for k, n in r.items()}
    return out


def _small(frame: DataFrame, rows: int) -> DataFrame:
    """A broadcast hint where the row count allows one."""
    return F.broadcast(frame) if rows <= BROADCAST_ROWS else frame


def select_copies(sized: DataFrame, plan: list[tuple[int, int, int]], repeats: int) -> DataFrame:
    """``sized`` (id, pattern, size, h) with ``copies``: how often each row is taken to meet the plan.

    ``plan`` has (pattern, size of the pattern, words to take); ``h`` is a
    seeded hash.  All rows get the whole copies; the rest goes to the rows of the
    smallest hashes that fit, equal rows counted one by one, and what is still
    missing to the one row beyond the cut whose size comes nearest.
    """
    spark = sized.sparkSession
    rows = [(p, min(repeats, w // n) if n else 0, w - min(repeats, w // n) * n if n else 0) for p, n, w in plan]
    todo = spark.createDataFrame([(p, b, r, 0) for p, b, r in rows if r > 0], "pattern int, base int, rest long, lo long")
    bits = 8 * LEVELS
    place = F.shiftrightunsigned(F.col("h"), 64 - bits)
    cuts = todo
    for level in range(1, LEVELS + 1):
        step = 1 << (bits - 8 * level)
        inside = sized.join(_small(cuts, len(rows)), "pattern").where((place >= F.col("lo")) & (place < F.col("lo") + step * BUCKETS) & (F.col("size") > 0))
        sums = inside.groupBy("pattern", F.floor(place / step).cast("long").alias("bucket")).agg(F.sum("size").alias("n"), F.first("rest").alias("rest"), F.first("base").alias("base"))
        upto = sums.withColumn("upto", F.sum("n").over(Window.partitionBy("pattern").orderBy("bucket"))).where("upto > rest")
        least = upto.groupBy("pattern").agg(F.min(F.struct("bucket", "rest", "upto", "n", "base")).alias("c"))
        cuts = cut(least.select("pattern", F.col("c.base").alias("base"), (F.col("c.rest") - F.col("c.upto") + F.col("c.n")).alias("rest"), (F.col("c.bucket") * step).alias("lo")))
    inside = sized.join(_small(cuts, len(rows)), "pattern").where((place == F.col("lo")) & (F.col("size") > 0))
    sums = inside.groupBy("pattern", "h", "size", "id").agg(F.count("*").alias("m"), F.first("rest").alias("rest"))
    before = F.coalesce(F.sum(F.col("size") * F.col("m")).over(Window.partitionBy("pattern").orderBy("h", "size", F.col("id").asc_nulls_last()).rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    # at the cut, k of m equal rows
    k = F.greatest(F.lit(0), F.least(F.col("m"), F.floor((F.col("rest") - before) / F.col("size")))).cast("long")
    edge = cut(sums.withColumn("k", k).select("pattern", "h", "size", "id", "m", "k", "rest"))
    gaps = edge.groupBy("pattern").agg((F.first("rest") - F.sum(F.col("k") * F.col("size"))).alias("gap")).where("gap > 0")
    # the rest of a pattern's words goes to the one document left whose size comes nearest
    beyond = sized.join(_small(cuts.select("pattern", "lo"), len(rows)), "pattern").where((place > F.col("lo")) & (F.col("size") > 0)).select("pattern", "h", "size", "id")
    free = beyond.union(edge.where("k < m").select("pattern", "h", "size", "id")).join(_small(gaps, len(rows)), "pattern")
    nearest = free.withColumn("off", F.abs(F.col("size") - F.col("gap"))).where("off < gap").groupBy("pattern").agg(F.min(F.struct("off", "h", "size", F.col("id").isNull().alias("none"), "id")).alias("c"))
    last = cut(nearest.select("pattern", F.col("c.h").alias("last_h"), F.col("c.size").alias("last_size"), F.col("c.id").alias("last_id")))
    is_last = (F.col("h") == F.col("last_h")) & (F.col("size") == F.col("last_size")) & F.col("id").eqNullSafe(F.col("last_id"))
    whole = spark.createDataFrame(rows, "pattern int, base int, more long").select("pattern", "base")
    ranged = sized.join(_small(whole, len(rows)), "pattern").join(_small(cuts.select("pattern", "lo"), len(rows)), "pattern", "left").join(_small(last, len(rows)), "pattern", "left").withColumn("last", F.coalesce(is_last, F.lit(False)))
    # patterns without a cut take their whole copies only
    apart = F.col("lo").isNotNull() & (F.col("size") > 0) & ((place == F.col("lo")) | F.col("last"))
    extra = F.when(F.col("lo").isNotNull() & (place < F.col("lo")), 1).otherwise(0)
    plain = ranged.where(~apart).select("id", "pattern", "size", F.least(F.lit(repeats), F.col("base") + extra).cast("long").alias("copies"))
    closing = ranged.where(apart & F.col("last") & (place != F.col("lo"))).groupBy("pattern", "h", "size", "id").agg(F.count("*").alias("m")).withColumn("k", F.lit(1).cast("long"))
    edge = edge.join(_small(last, len(rows)), "pattern", "left").select("pattern", "h", "size", "id", "m", (F.col("k") + F.coalesce(is_last, F.lit(False)).cast("long")).alias("k"))
    edge = edge.unionByName(closing)
    # equal rows of the last bucket come back as counts, in groups of bounded size
    groups = edge.join(_small(whole, len(rows)), "pattern").select("*", F.explode(F.sequence(F.lit(0).cast("long"), F.floor((F.col("m") - 1) / EQUAL))).alias("g"))
    each = groups.select("*", F.explode(F.sequence(F.col("g") * EQUAL, F.least(F.col("m"), (F.col("g") + 1) * EQUAL) - 1)).alias("i"))
    near = each.select("id", "pattern", "size", F.least(F.lit(repeats), F.col("base") + F.when(F.col("i") < F.col("k"), 1).otherwise(0)).cast("long").alias("copies"))
    return plain.union(near)


def mix(docs: DataFrame, id_col: str, text_col: str, source_col: str, weights: tuple[int, ...] = (5, 2, 1), share: Fraction = Fraction(3, 2), repeats: int = 2, seed: int = 0) -> tuple[DataFrame, list]:
    """Rows (id, source, size, copies) and the list (source, size, target).

    ``source_col`` is one source or an array of sources; a row of several
    sources can serve the quota of each.  Sources in order of code points take
    the weights in turn; their targets share ``share`` times all words.
    """
    kind = dict(docs.dtypes)[source_col]
    names = F.array_sort(F.array_distinct(F.col(source_col))) if kind.startswith("array") else F.array(F.col(source_col))
    names = F.when(F.size(names) > 0, names).otherwise(F.array(F.lit(None).cast("string")))
    h = F.xxhash64(F.lit(seed), F.col(id_col), F.col(text_col))
    sized = cut(docs.select(F.col(id_col).cast("long").alias("id"), names.alias("names"), F.coalesce(F.regexp_count(F.col(text_col), F.lit(WORD)), F.lit(0)).cast("long").alias("size"), h.alias("h")))
    found = sized.groupBy("names").agg(F.sum("size").alias("n")).limit(PATTERNS + 1).collect()
    if len(found) > PATTERNS:
        raise ValueError(f"more than {PATTERNS} patterns of sources; group the sources first")
    totals = [(list(r.names or [None]), r.n) for r in found]
    totals.sort(key=lambda x: [(s is None, s or "") for s in x[0]])
    names = sorted({s for x, _ in totals for s in x}, key=lambda s: (s is None, s or ""))
    number = {s: j for j, s in enumerate(names)}
    sizes = [0] * len(names)
    for x, n in totals:
        for s in x:
            sizes[number[s]] += n
    targets = water_fill(sizes, [weights[i % len(weights)] for i in range(len(names))], share * sum(n for _, n in totals), repeats)
    flow = flow_by_parts([n for _, n in totals], [[number[s] for s in x] for x, _ in totals], [round(t) for t in targets], repeats)
    spark = docs.sparkSession
    patterns = spark.createDataFrame([(x, i) for i, (x, _) in enumerate(totals)], "names array<string>, pattern int")
    known = sized.alias("d").join(_small(patterns, len(totals)).alias("p"), F.expr("d.names <=> p.names")).select("d.id", "d.size", "d.h", "p.pattern")
    chosen = select_copies(known, [(i, n, sum(f.values())) for i, ((_, n), f) in enumerate(zip(totals, flow))], repeats)
    named = chosen.join(_small(patterns, len(totals)), "pattern")
    return named.select("id", "names", "size", "copies"), [(s, n, float(t)) for s, n, t in zip(names, sizes, targets)]


def op10_mix_sources(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mixed_documents(table(spark, sf_dir, "documents"))


def mixed_documents(docs: DataFrame) -> DataFrame:
    """The query's columns for any documents table."""
    rows, sources = mix(docs, "doc_id", "text", "source")
    quotas = _small(docs.sparkSession.createDataFrame([([s], n, t) for s, n, t in sources], "names array<string>, source_size long, target double"), len(sources))
    return rows.alias("d").join(quotas.alias("q"), F.expr("d.names <=> q.names")).select(F.col("d.id").alias("doc_id"), F.col("d.size").alias("size"), "q.source_size", "q.target", (F.col("d.size") * F.col("d.copies")).alias("taken"))
