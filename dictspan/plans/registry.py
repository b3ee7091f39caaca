"""Registered queries of the extraction library and their SQL; every query reads its whole tables."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from dictspan.operators import baselines as B
from dictspan.operators import metrics as M
from dictspan.operators import partition as P
from dictspan.operators import relational as R
from dictspan.operators import segindex as I
from dictspan.operators import weights as W
from dictspan.operators.extract import candidates, collected, documents_with_hits, extract_with, search, work_counters
from dictspan.plans.extractor import extract
from dictspan.plans.session import scratch
from dictspan.plans.sqlsurface import surface_queries
from dictspan.plans.workloads import workload_queries
from dictspan.sources.fixtures import FIXTURES, VOCABULARY_SQL, Fixture, brute_force_sql, vocabulary
from dictspan.sources.tables import html_to_text, load_table, page_titles, read_dictionary, write_matches
from dictspan.streaming.streams import stream_queries

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
ORACLES: dict[str, str] = {}


def add(name: str, query: Query, sql: str | None = None) -> None:
    QUERIES[name] = query
    if sql is not None:
        ORACLES[name] = sql


def on(key: str, f: Callable[[DataFrame, DataFrame], DataFrame]) -> Query:
    """A query on the documents and entities of a fixture."""
    x = FIXTURES[key]
    return lambda s, d: f(x.documents(s, d), x.entities(s, d))


def ents(x: Fixture) -> str:
    return f"WITH ents AS (SELECT entity_id, entity, length(entity)::INT AS n FROM ({x.entities_sql}))"


def even_sql(x: Fixture, tau: int) -> str:
    """CTEs up to seg_rows: the even split, with remainders."""
    t = tau + 1
    return f"""{ents(x)},
cutters AS (SELECT entity_id, entity, n, i, n // {t} AS base, n % {t} AS more FROM ents, (SELECT unnest(range({t}))::INT AS i) WHERE n > {tau}),
seg_rows AS (SELECT entity_id, (i + 1)::INT AS seg_no, (i * base + least(i, more) + 1)::INT AS seg_start,
  substring(entity, i * base + least(i, more) + 1, base + (i < more)::INT) AS seg,
  left(entity, i * base + least(i, more)) AS left_part,
  substring(entity, i * base + least(i, more) + 1 + base + (i < more)::INT, n) AS right_part,
  reverse(left(entity, i * base + least(i, more))) AS left_rev, n AS ent_len FROM cutters)
"""


def windows_sql(x: Fixture) -> str:
    """CTE wins: every window of a segment's length, for the CTE seg_rows."""
    return f""", docs AS ({x.documents_sql}), lens AS (SELECT DISTINCT length(seg) AS k FROM seg_rows),
places AS (SELECT doc_id, text, unnest(generate_series(1, length(text)))::INT AS pos FROM docs),
wins AS (SELECT doc_id, pos, k, substring(text, pos, k) AS w FROM places, lens WHERE pos + k - 1 <= length(text))
"""


def segment_filter_sql(x: Fixture, tau: int) -> str:
    """CTE matches for larger fixtures: spans around any place that equals a piece, each compared with the whole entity."""
    return f"""{even_sql(x, tau)}, docs AS MATERIALIZED ({x.documents_sql}),
held AS (SELECT doc_id, text, seg FROM docs JOIN (SELECT DISTINCT seg FROM seg_rows) ON contains(text, seg)),
plc AS (SELECT doc_id, seg, unnest(list_filter(generate_series(1, length(text) - length(seg) + 1), lambda i: substring(text, i, length(seg)) = seg))::INT AS pos FROM held),
cand AS (SELECT DISTINCT doc_id, entity_id, pos - seg_start + 1 AS first, n FROM plc JOIN seg_rows USING (seg) JOIN ents USING (entity_id)),
shifts AS (SELECT a, b FROM (SELECT unnest(generate_series(-{tau}, {tau}))::INT AS a), (SELECT unnest(generate_series(-{tau}, {tau}))::INT AS b)),
spans AS (SELECT DISTINCT doc_id, entity_id, (first + a)::INT AS start, (n + b)::INT AS length FROM cand, shifts WHERE first + a >= 1 AND n + b >= 1),
near AS (SELECT doc_id, entity_id, start, length, substring(text, start, length) AS span, entity FROM spans JOIN docs USING (doc_id) JOIN ents USING (entity_id) WHERE start + length - 1 <= length(text)),
matches AS (SELECT doc_id::BIGINT AS doc_id, entity_id::BIGINT AS entity_id, start, length, span, levenshtein(span, entity)::INT AS dist FROM near WHERE levenshtein(span, entity) <= {tau})
"""


MATCH_COLUMNS = "doc_id, entity_id, start, length, span, dist"
SUMMARY = "SELECT entity_id, dist, count(*) AS n_matches, count(DISTINCT doc_id) AS n_docs FROM matches GROUP BY entity_id, dist"


def summary(matches: DataFrame) -> DataFrame:
    return matches.groupBy("entity_id", "dist").agg(F.count("*").alias("n_matches"), F.countDistinct("doc_id").alias("n_docs"))


def engine(tau: int, search_: str = "automaton", extension: str = "subtrie", **options):
    return lambda docs, e: extract_with(docs, I.build_segment_index(e, tau), tau, search_, extension, **options)


def _extraction() -> None:
    e1, p1, p2, u1 = (brute_force_sql(FIXTURES[k], t) for k, t in (("e", 1), ("p", 1), ("p", 2), ("u", 1)))
    s2, lp2, l4 = (segment_filter_sql(FIXTURES[k], t) for k, t in (("s", 2), ("lp", 2), ("l", 4)))
    for ext in ("plain", "subtrie", "shared"):
        add(f"extract_even_{ext}_e", on("e", engine(1, "automaton", ext)), e1 + f"SELECT {MATCH_COLUMNS} FROM matches")
        add(f"extract_even_{ext}_p", on("p", lambda d, e, ext=ext: summary(engine(2, "automaton", ext)(d, e))), p2 + SUMMARY)
        add(f"extract_even_{ext}_c", on("c", lambda d, e, ext=ext: summary(engine(1, "automaton", ext)(d, e))))
        add(f"extract_even_{ext}_s", on("s", engine(2, "automaton", ext)), s2 + f"SELECT {MATCH_COLUMNS} FROM matches")
        add(f"extract_even_{ext}_lp", on("lp", engine(2, "automaton", ext)), lp2 + f"SELECT {MATCH_COLUMNS} FROM matches")
    add("extract_even_walk_e", on("e", engine(1, "walk", "plain")), e1 + f"SELECT {MATCH_COLUMNS} FROM matches")
    add("extract_even_relational_e", on("e", engine(1, "join", "plain")), e1 + f"SELECT {MATCH_COLUMNS} FROM matches")
    add("extract_even_relational_p", on("p", lambda d, e: summary(engine(1, "join", "plain")(d, e))), p1 + SUMMARY)
    add("extract_unbucketed_e", on("e", engine(1, "join", "plain", bucketed=False)), e1 + f"SELECT {MATCH_COLUMNS} FROM matches")
    add("extract_untightened_e", on("e", engine(1, "join", "plain", tighten=False)), e1 + f"SELECT {MATCH_COLUMNS} FROM matches")
    add("extract_even_shared_u", on("u", engine(1, extension="shared")), u1 + f"SELECT {MATCH_COLUMNS} FROM matches")
    add("extract_even_shared_l", on("l", engine(4, extension="shared")), l4 + f"SELECT {MATCH_COLUMNS} FROM matches")
    add("extract_even_subtrie_l", on("l", engine(4)), l4 + f"SELECT {MATCH_COLUMNS} FROM matches")
    for tau in (2, 3):
        add(f"extract_tau{tau}_e", on("e", lambda d, e, t=tau: summary(engine(t)(d, e))), brute_force_sql(FIXTURES["e"], tau) + SUMMARY)
    add("extract_tau1_p", on("p", lambda d, e: summary(engine(1)(d, e))), p1 + SUMMARY)
    add("extract_weighted_e", on("e", lambda d, e: extract(d, e, 1, "weighted")), e1 + f"SELECT {MATCH_COLUMNS} FROM matches")
    add("extract_weighted_p", on("p", lambda d, e: summary(extract(d, e, 2, "weighted"))), p2 + SUMMARY)
    add("extract_sampled_e", on("e", lambda d, e: extract(d, e, 1, "sampled")), e1 + f"SELECT {MATCH_COLUMNS} FROM matches")
    add("extract_document_policy_e", on("e", lambda d, e: extract(d, e, 1, "document")), e1 + f"SELECT {MATCH_COLUMNS} FROM matches")
    for k in ("s", "c", "lp"):
        add(f"extract_weighted_{k}", on(k, lambda d, e, t=1 if k == "c" else 2: summary(extract(d, e, t, "weighted"))), None if k == "c" else (s2 if k == "s" else lp2) + SUMMARY)


def _splits() -> None:
    for k, tau in (("s", 2), ("l", 4), ("u", 2), ("c", 2)):
        add(f"split_even_{k}", on(k, lambda d, e, t=tau: P.split_even(e, t)), even_sql(FIXTURES[k], tau) + "SELECT * FROM seg_rows")
        add(f"split_check_{k}", on(k, lambda d, e, t=tau: P.check_split(P.split_even(e, t), e, t).agg(F.count("*").alias("n_bad"))), even_sql(FIXTURES[k], tau) + f"SELECT count(*) AS n_bad FROM (SELECT entity_id, string_agg(seg, '' ORDER BY seg_no) AS w, count(*) AS k FROM seg_rows GROUP BY 1) JOIN ents USING (entity_id) WHERE w <> entity OR k <> {tau + 1}")
    c = FIXTURES["c"]
    add("posting_lists_c", on("c", lambda d, e: I.posting_lists(I.build_segment_index(e, 2)).select("seg", F.array_join(F.transform("entity_ids", lambda i: i.cast("string")), ",").alias("ids"), "n_postings")), even_sql(c, 2) + "SELECT seg, string_agg(entity_id::VARCHAR, ',' ORDER BY entity_id) AS ids, count(*) AS n_postings FROM seg_rows GROUP BY seg")
    nodes = ", posts AS (SELECT seg, count(*) AS n FROM seg_rows GROUP BY seg), pre AS (SELECT left(seg, d) AS prefix, d AS depth, d = length(seg) AS fin, n FROM posts, LATERAL (SELECT unnest(generate_series(1, length(seg)))::INT AS d)) SELECT prefix, depth, CASE WHEN depth > 1 THEN left(prefix, depth - 1) ELSE '' END AS parent, bool_or(fin) AS is_terminal, sum(CASE WHEN fin THEN n ELSE 0 END)::BIGINT AS n_postings FROM pre GROUP BY prefix, depth"
    for k in ("s", "c"):
        add(f"trie_nodes_{k}", on(k, lambda d, e: I.trie_nodes(I.build_segment_index(e, 2))), even_sql(FIXTURES[k], 2) + nodes)
    sides = ", sides AS (SELECT seg, 'left' AS side, entity_id, seg_no, left_rev AS rest FROM seg_rows UNION ALL SELECT seg, 'right', entity_id, seg_no, right_part FROM seg_rows)"
    add("two_level_nodes_c", on("c", lambda d, e: I.two_level_nodes(I.build_segment_index(e, 2))), even_sql(c, 2) + sides + " SELECT seg, side, d AS depth, left(rest, d) AS prefix, count(*) AS n_below, count(*) FILTER (d = length(rest)) AS n_ending FROM sides, LATERAL (SELECT unnest(generate_series(0, length(rest)))::INT AS d) GROUP BY ALL")
    add("sorted_remainders_c", on("c", lambda d, e: I.sorted_remainders(I.build_segment_index(e, 2))), even_sql(c, 2) + sides + ", ranked AS (SELECT *, row_number() OVER w AS place, coalesce(lag(rest) OVER w, '') AS b FROM sides WINDOW w AS (PARTITION BY seg, side ORDER BY rest, entity_id, seg_no)) SELECT seg, side, place::INT AS place, entity_id, seg_no, rest, len(list_filter(generate_series(1, least(length(rest), length(b))), lambda i: left(rest, i) = left(b, i)))::INT AS common FROM ranked")
    for k in ("e", "s"):
        for m in ("walk", "automaton", "join"):
            add(f"search_{m}_{k}", on(k, lambda d, e, m=m, t=1 if k == "e" else 2: search(d, I.build_segment_index(e, t), t, m)), even_sql(FIXTURES[k], 1 if k == "e" else 2) + windows_sql(FIXTURES[k]) + "SELECT doc_id, pos AS hit_start, k::INT AS hit_len, w AS seg FROM wins WHERE w IN (SELECT seg FROM seg_rows)")
    for k, tau in (("e", 1), ("s", 2), ("u", 2), ("c", 2)):
        sql = even_sql(FIXTURES[k], tau) + windows_sql(FIXTURES[k]) + "SELECT count(*)::BIGINT AS candidates FROM wins JOIN seg_rows ON w = seg"
        add(f"candidates_even_{k}", on(k, lambda d, e, t=tau: M.candidates_from_weights(I.build_segment_index(e, t), W.weights_shared(d, e, t))), sql)
    add("candidates_weighted_e", on("e", lambda d, e: P.split_dp(e, W.weights_shared(d, e, 1), 1).agg(F.sum("seg_weight").cast("long").alias("candidates"))), split_costs_sql(FIXTURES["e"], 1) + "SELECT sum(plan_weight)::BIGINT AS candidates FROM costs")
    add("candidates_weighted_u", on("u", lambda d, e: P.split_dp(e, W.weights_shared(d, e, 2), 2).agg(F.sum("seg_weight").cast("long").alias("candidates"))), split_costs_sql(FIXTURES["u"], 2) + "SELECT sum(plan_weight)::BIGINT AS candidates FROM costs")
    add("prefilter_e", on("e", lambda d, e: documents_with_hits(d, I.build_segment_index(e, 1), 1).select("doc_id")), even_sql(FIXTURES["e"], 1) + windows_sql(FIXTURES["e"]) + "SELECT DISTINCT doc_id FROM wins WHERE w IN (SELECT seg FROM seg_rows)")


def split_costs_sql(x: Fixture, tau: int) -> str:
    """CTE costs(entity_id, plan_weight): the least total over all ways to cut, by tau steps of dynamic programming."""
    steps = ""
    for i in range(1, tau + 2):
        prev = "SELECT entity_id, 0 AS z, 0::BIGINT AS w FROM ents WHERE n > %d" % tau if i == 1 else f"SELECT * FROM m{i - 1}"
        steps += f", m{i} AS (SELECT p.entity_id, s.z, min(p.w + s.c)::BIGINT AS w FROM ({prev}) p JOIN subs s ON p.entity_id = s.entity_id AND s.a = p.z GROUP BY 1, 2)"
    return f"""{ents(x)}, docs AS ({x.documents_sql}),
cells AS (SELECT entity_id, n, a, z, substring(entity, a + 1, z - a) AS g FROM ents, LATERAL (SELECT unnest(range(n))::INT AS a), LATERAL (SELECT unnest(generate_series(a + 1, n))::INT AS z)),
lens AS (SELECT DISTINCT z - a AS k FROM cells),
places AS (SELECT text, unnest(generate_series(1, length(text)))::INT AS pos FROM docs),
grams AS (SELECT substring(text, pos, k) AS g, count(*) AS c FROM places, lens WHERE pos + k - 1 <= length(text) GROUP BY 1),
subs AS (SELECT entity_id, a, z, coalesce(c, 0) AS c FROM cells LEFT JOIN grams USING (g))
{steps}, costs AS (SELECT m{tau + 1}.entity_id, w AS plan_weight FROM m{tau + 1} JOIN ents ON m{tau + 1}.entity_id = ents.entity_id AND z = n)
"""


def _weights() -> None:
    e = FIXTURES["e"]
    grams = f"{ents(e)}, docs AS ({e.documents_sql}), places AS (SELECT doc_id, text, unnest(generate_series(1, length(text)))::INT AS pos FROM docs)"
    counts = grams + ", grams AS (SELECT doc_id, pos, k, substring(text, pos, k) AS gram FROM places, (SELECT unnest(generate_series(1, 6))::INT AS k) WHERE pos + k - 1 <= length(text))"
    wanted = ", wanted AS (SELECT DISTINCT substring(entity, a, k) AS gram FROM ents, LATERAL (SELECT unnest(generate_series(1, n))::INT AS a), (SELECT unnest(generate_series(1, 6))::INT AS k) WHERE a + k - 1 <= n)"
    add("weights_capped_e", on("e", lambda d, x: W.weights_capped(d, 6)), counts + " SELECT gram, count(*) AS weight FROM grams GROUP BY gram")
    add("weights_all_suffixes_e", on("e", lambda d, x: W.weights_all_suffixes(d)), grams + " SELECT substring(text, pos, k) AS gram, count(*) AS weight FROM places, LATERAL (SELECT unnest(generate_series(1, length(text) - pos + 1))::INT AS k) GROUP BY 1")
    for m in ("join", "walk", "automaton"):
        add(f"weights_shared_{m}_e", on("e", lambda d, x, m=m: W.weights_shared(d, x, 1, m)), counts + wanted + " SELECT gram, count(*) AS weight FROM grams JOIN wanted USING (gram) GROUP BY gram")
    add("deepest_match_e", on("e", lambda d, x: W.deepest_matches(d, x, 1)), counts + wanted + " SELECT doc_id, pos AS start, max(k)::INT AS depth FROM grams JOIN wanted USING (gram) GROUP BY doc_id, pos")
    add("weights_sampled_e", on("e", lambda d, x: W.weights_sampled(d, x, 1, 10)))
    law = " SELECT round(exp(regr_intercept(ln(w), ln(n))), 6) AS alpha, round(regr_slope(ln(w), ln(n)), 6) AS beta, count(*) AS lengths FROM (SELECT length(gram)::DOUBLE AS n, avg(weight) AS w FROM (SELECT gram, count(*) AS weight FROM grams JOIN wanted USING (gram) GROUP BY gram) GROUP BY 1)"
    add("weight_law_e", on("e", lambda d, x: P.fit_weight_law(W.weights_shared(d, x, 1)).select(F.round("alpha", 6).alias("alpha"), F.round("beta", 6).alias("beta"), "lengths")), counts + wanted + law)
    for m in P.METHODS:
        add(f"split_cost_{m.replace('+', '_')}_e", on("e", lambda d, x, m=m: M.plan_weights(P.split_dp(x, W.weights_shared(d, x, 1), 1, m))), split_costs_sql(e, 1) + "SELECT * FROM costs")
    cuts = split_costs_sql(e, 1) + "SELECT entity_id, z::INT AS cut FROM (SELECT s.entity_id, s.z, row_number() OVER (PARTITION BY s.entity_id ORDER BY s.c + t.c, s.z) AS r FROM subs s JOIN subs t ON s.entity_id = t.entity_id AND s.a = 0 AND t.a = s.z JOIN ents ON ents.entity_id = s.entity_id AND t.z = ents.n) WHERE r = 1"
    for m in ("plain", "pruned"):
        add(f"split_cuts_{m}_e", on("e", lambda d, x, m=m: P.split_dp(x, W.weights_shared(d, x, 1), 1, m).where("seg_no = 1").select("entity_id", F.col("seg_len").alias("cut"))), cuts)
    add("split_cost_enumerated_e", on("e", lambda d, x: P.split_enumerate(x, W.weights_shared(d, x, 1), 1).select("entity_id", "plan_weight")), split_costs_sql(e, 1) + "SELECT * FROM costs")
    add("split_cost_pruned_e2", on("e", lambda d, x: M.plan_weights(P.split_dp(x, W.weights_shared(d, x, 2), 2))), split_costs_sql(e, 2) + "SELECT * FROM costs")
    add("split_cost_pruned_c", on("c", lambda d, x: M.plan_weights(P.split_dp(x, W.weights_shared(d, x, 2), 2))))
    add("segment_costs_e", on("e", lambda d, x: M.segment_costs(I.build_segment_index(x, 1), W.weights_shared(d, x, 1))), even_sql(e, 1) + windows_sql(e) + ", w AS (SELECT w AS seg, count(*) AS weight FROM wins GROUP BY 1), p AS (SELECT seg, count(*) AS n_postings FROM seg_rows GROUP BY 1) SELECT seg, n_postings, coalesce(weight, 0)::BIGINT AS weight, (n_postings * coalesce(weight, 0))::BIGINT AS cost FROM p LEFT JOIN w USING (seg)")


def hit_candidates(docs: DataFrame, entities: DataFrame) -> DataFrame:
    """Candidates counted one by one from hits (S5), which the weights must agree with (M1)."""
    index = I.build_segment_index(entities, 1)
    return candidates(search(docs, index, 1), index).agg(F.count("*").alias("candidates"))


def _baselines() -> None:
    e1, p1 = brute_force_sql(FIXTURES["e"], 1), brute_force_sql(FIXTURES["p"], 1)
    full = f"SELECT {MATCH_COLUMNS} FROM matches"
    add("brute_force_e", on("e", lambda d, e: B.brute_force(d, e, 1)), e1 + full)
    add("brute_force_p", on("p", lambda d, e: summary(B.brute_force(d, e, 1))), p1 + SUMMARY)
    add("exact_extract_p", on("p", lambda d, e: summary(B.exact_extract(d, e))), brute_force_sql(FIXTURES["p"], 0) + SUMMARY)
    x = FIXTURES["l"]
    add("exact_extract_l", on("l", B.exact_extract), f"WITH docs AS ({x.documents_sql}), ents AS ({x.entities_sql}), held AS (SELECT * FROM docs JOIN ents ON contains(text, entity)), plc AS (SELECT *, unnest(generate_series(1, length(text) - length(entity) + 1))::INT AS start FROM held) SELECT doc_id, entity_id, start, length(entity)::INT AS length, entity AS span, 0 AS dist FROM plc WHERE substring(text, start, length(entity)) = entity")
    add("valid_spans_e", on("e", lambda d, e: B.valid_spans(d, e, 1)), e1 + "SELECT doc_id, start, len AS length, span FROM spans")
    for inner in ("substrings", "suffixes"):
        add(f"probe_{inner}_e", on("e", lambda d, e, i=inner: B.probe(d, e, 1, i)), e1 + full)
    for q in (2, 3):
        add(f"gram_q{q}_e", on("e", lambda d, e, q=q: B.gram_extract(d, e, 1, q)), e1 + full)
        add(f"gram_q{q}_p", on("p", lambda d, e, q=q: summary(B.gram_extract(d, e, 1, q))), p1 + SUMMARY)
    # more edits: weak entities go to brute force, and more than one piece has a neighbourhood
    e2, e3, p2 = brute_force_sql(FIXTURES["e"], 2), brute_force_sql(FIXTURES["e"], 3), brute_force_sql(FIXTURES["p"], 2)
    for tau, sql in ((2, e2), (3, e3)):
        add(f"gram_q2_e_tau{tau}", on("e", lambda d, e, t=tau: B.gram_extract(d, e, t, 2)), sql + full)
        add(f"neighborhood_e_tau{tau}", on("e", lambda d, e, t=tau: B.neighborhood_extract(d, e.where(F.length("entity") > t // 2), t, 3)), sql + full)
        add(f"span_join_e_tau{tau}", on("e", lambda d, e, t=tau: B.span_join(d, e.where(F.length("entity") > t), t)), sql + full + f" WHERE entity_id IN (SELECT entity_id FROM ents WHERE length(entity) > {tau})")
    add("gram_q3_p_tau2", on("p", lambda d, e: summary(B.gram_extract(d, e, 2, 3))), p2 + SUMMARY)
    add("neighborhood_p_tau2", on("p", lambda d, e: summary(B.neighborhood_extract(d, e, 2, 6))), p2 + SUMMARY)
    add("gram_q4_u", on("u", lambda d, e: B.gram_extract(d, e, 1, 4)), brute_force_sql(FIXTURES["u"], 1) + full)
    add("neighborhood_s_tau2", on("s", lambda d, e: B.neighborhood_extract(d, e, 2, 6)), segment_filter_sql(FIXTURES["s"], 2) + full)
    add("gram_q3_s_tau2", on("s", lambda d, e: B.gram_extract(d, e, 2, 3)), segment_filter_sql(FIXTURES["s"], 2) + full)
    add("neighborhood_e", on("e", lambda d, e: B.neighborhood_extract(d, e, 1, 3)), e1 + full)
    add("neighborhood_p", on("p", lambda d, e: summary(B.neighborhood_extract(d, e, 1, 6))), p1 + SUMMARY)
    add("span_join_e", on("e", lambda d, e: B.span_join(d, e, 1)), e1 + full)
    add("span_join_p", on("p", lambda d, e: summary(B.span_join(d, e, 1))), p1 + SUMMARY)
    add("membership_filter_e", on("e", lambda d, e: B.membership_filter(d, e, 1).select("doc_id")), even_sql(FIXTURES["e"], 1) + ", k AS (SELECT min(length(seg)) AS k FROM seg_rows), heads AS (SELECT DISTINCT left(seg, k) AS head FROM seg_rows, k) " + f"SELECT doc_id FROM ({FIXTURES['e'].documents_sql}) WHERE EXISTS (SELECT 1 FROM heads WHERE contains(text, head))")
    add("hit_candidates_e", on("e", hit_candidates), ORACLES["candidates_even_e"])
    add("top_entities_e", on("e", lambda d, e: B.top_entities(engine(1)(d, e), 3)), e1 + "SELECT entity_id, count(DISTINCT doc_id) AS n_docs, count(*) AS n_matches FROM matches GROUP BY 1 ORDER BY 2 DESC, 1 LIMIT 3")
    # measures
    for k in ("s", "l", "u"):
        f = FIXTURES[k]
        side = "SELECT '{}' AS side, count(x) AS n, round(avg(length(x)), 6) AS avg_len, max(length(x))::INT AS max_len, min(length(x))::INT AS min_len FROM (SELECT {} AS x FROM ({}))"
        add(f"table2_stats_{k}", on(k, lambda d, e: M.text_statistics(e, "entity").select(F.lit("dictionary").alias("side"), "*").union(M.text_statistics(d, "text").select(F.lit("documents").alias("side"), "*"))), side.format("dictionary", "entity", f.entities_sql) + " UNION ALL " + side.format("documents", "text", f.documents_sql))
    u = FIXTURES["u"]
    add("index_rows_even_u", on("u", lambda d, e: M.stored_characters(I.build_segment_index(e, 4), ["seg"])), even_sql(u, 4) + "SELECT count(*) AS n_rows, sum(length(seg))::BIGINT AS n_chars FROM seg_rows")
    add("index_rows_sorted_u", on("u", lambda d, e: M.stored_characters(I.build_segment_index(e, 4), ["left_rev", "right_part"])), even_sql(u, 4) + "SELECT count(*) AS n_rows, sum(length(left_rev) + length(right_part))::BIGINT AS n_chars FROM seg_rows")
    add("index_rows_gram_u", on("u", lambda d, e: M.stored_characters(B.gram_index(e, 4), ["gram"])), ents(u) + " SELECT sum(greatest(0, n - 3))::BIGINT AS n_rows, sum(4 * greatest(0, n - 3))::BIGINT AS n_chars FROM ents")
    add("index_rows_suffix_u", on("u", lambda d, e: M.stored_characters(W.dictionary_grams(e, 12), ["gram"])), ents(u) + ", g AS (SELECT DISTINCT substring(entity, a, k) AS gram FROM ents, LATERAL (SELECT unnest(generate_series(1, n))::INT AS a), (SELECT unnest(generate_series(1, 12))::INT AS k) WHERE a + k - 1 <= n) SELECT count(*) AS n_rows, sum(length(gram))::BIGINT AS n_chars FROM g")
    heads = even_sql(u, 2) + ", heads AS (SELECT entity_id, seg_no, left(seg, 6) AS h FROM seg_rows), variants AS (SELECT entity_id, seg_no, h AS v FROM heads UNION SELECT entity_id, seg_no, left(h, i - 1) || substring(h, i + 1) FROM heads, LATERAL (SELECT unnest(generate_series(1, length(h)))::INT AS i)) "
    add("index_rows_neighborhood_u", on("u", lambda d, e: M.stored_characters(B.neighborhood_index(e, 4, 6), ["variant"])), heads + "SELECT count(*) AS n_rows, sum(length(v))::BIGINT AS n_chars FROM variants")
    c = FIXTURES["c"]
    add("sharing_ratio_c", on("c", lambda d, e: M.sharing_ratio(I.build_segment_index(e, 2), e)), even_sql(c, 2) + ", nodes AS (SELECT DISTINCT left(seg, d) FROM seg_rows, LATERAL (SELECT unnest(generate_series(1, length(seg)))::INT AS d)) SELECT (SELECT sum(n) FROM ents)::BIGINT AS characters, (SELECT count(*) FROM nodes) AS nodes, round((SELECT sum(n) FROM ents) / (SELECT count(*) FROM nodes), 6) AS ratio")
    add("space_model_c", on("c", lambda d, e: M.space_model(e, I.build_segment_index(e, 2), 2)), even_sql(c, 2) + ", nodes AS (SELECT DISTINCT left(seg, d) FROM seg_rows, LATERAL (SELECT unnest(generate_series(1, length(seg)))::INT AS d)) SELECT count(*) AS n_entities, (count(*) * 3)::BIGINT AS postings, (count(*) * 6)::BIGINT AS sorted_entries, sum(n)::BIGINT AS characters, (SELECT count(*) FROM nodes) AS nodes FROM ents")
    add("strategy_count_s", on("s", lambda d, e: M.strategy_counts(e, 2)), ents(FIXTURES["s"]) + " SELECT entity_id, n AS length, ((n - 1) * (n - 2) // 2)::BIGINT AS n_splits FROM ents WHERE n > 2")
    add("span_counts_e", on("e", lambda d, e: M.span_counts(d, e, 1)), brute_force_sql(FIXTURES["e"], 1) + ", v AS (SELECT doc_id, count(*) AS k FROM spans GROUP BY 1) SELECT docs.doc_id, (length(text) * (length(text) + 1) // 2)::BIGINT AS all_spans, coalesce(k, 0)::BIGINT AS valid_spans FROM docs LEFT JOIN v USING (doc_id)")
    add("recall_exact_vs_approx_e", on("e", lambda d, e: M.recall_precision(engine(0)(d, e), engine(1)(d, e))), e1 + "SELECT count(*) FILTER (dist = 0) AS n_found, count(*) AS n_true, count(*) FILTER (dist = 0) AS n_common, round(count(*) FILTER (dist = 0) / count(*), 6) AS recall, 1.0::DOUBLE AS precision FROM matches")
    add("recall_engine_e", on("e", lambda d, e: M.recall_precision(engine(1)(d, e), B.brute_force(d, e, 1))), e1 + "SELECT count(*) AS n_found, count(*) AS n_true, count(*) AS n_common, 1.0::DOUBLE AS recall, 1.0::DOUBLE AS precision FROM matches")
    for ext in ("plain", "subtrie", "shared"):
        add(f"work_{ext}_c", on("c", lambda d, e, x=ext: work_counters(d, collected(I.build_segment_index(e, 1), 1), extension=x)))


def _relational() -> None:
    e1 = brute_force_sql(FIXTURES["e"], 1)

    def op(name: str, f: Callable[[DataFrame, SparkSession, str], DataFrame], sql: str) -> None:
        add(f"ops_{name}", lambda s, d: f(engine(1)(FIXTURES["e"].documents(s, d), FIXTURES["e"].entities(s, d)), s, d), e1 + sql)

    ev = lambda s, d, *c: load_table(s, d, "events", [*c])
    docs = lambda s, d: FIXTURES["e"].documents(s, d)
    op("confidence", lambda m, s, d: R.with_confidence(m).where("confidence >= 0.8").select("doc_id", "entity_id", "start", "length", "confidence"), "SELECT doc_id, entity_id, start, length, round(1 - dist / length, 6) AS confidence FROM matches WHERE round(1 - dist / length, 6) >= 0.8")
    op("context", lambda m, s, d: R.with_context(m, docs(s, d), 3).select("doc_id", "entity_id", "start", "length", "context"), "SELECT doc_id, entity_id, start, length, substring(text, greatest(1, start - 3), start + length + 3 - greatest(1, start - 3)) AS context FROM matches JOIN docs USING (doc_id)")
    op("filter_like", lambda m, s, d: m.where(F.col("span").like("e%r_") | F.col("span").rlike("^c.*k$") | F.col("entity_id").isin(0, 1)), f"SELECT {MATCH_COLUMNS} FROM matches WHERE span LIKE 'e%r_' OR regexp_matches(span, '^c.*k$') OR entity_id IN (0, 1)")
    op("join_entities", lambda m, s, d: m.join(F.broadcast(FIXTURES["e"].entities(s, d)), "entity_id").groupBy("entity").agg(F.count("*").alias("n")), "SELECT entity, count(*) AS n FROM matches JOIN ents USING (entity_id) GROUP BY 1")
    op("join_events_merge", lambda m, s, d: m.join(ev(s, d, "event_id", "event_type").hint("merge"), F.col("doc_id") == F.col("event_id")).groupBy("event_type", "entity_id").agg(F.count("*").alias("n")), "SELECT event_type, entity_id, count(*) AS n FROM matches JOIN events ON doc_id = event_id GROUP BY ALL")
    op("join_events_hash", lambda m, s, d: m.join(ev(s, d, "event_id", "value").hint("shuffle_hash"), F.col("doc_id") == F.col("event_id")).groupBy("entity_id").agg(F.round(F.sum("value"), 2).alias("total")), "SELECT entity_id, round(sum(value), 2) AS total FROM matches JOIN events ON doc_id = event_id GROUP BY 1")
    op("left_labels", lambda m, s, d: m.join(load_table(s, d, "labels"), "doc_id", "left").groupBy("quality", "toxic").agg(F.count("*").alias("n")), "SELECT quality, toxic, count(*) AS n FROM matches LEFT JOIN labels USING (doc_id) GROUP BY ALL")
    op("semi", lambda m, s, d: ev(s, d, "event_id", "user_id").join(m, F.col("event_id") == F.col("doc_id"), "left_semi"), "SELECT event_id, user_id FROM events WHERE event_id IN (SELECT doc_id FROM matches)")
    op("anti", lambda m, s, d: ev(s, d, "event_id", "user_id").join(m, F.col("event_id") == F.col("doc_id"), "left_anti"), "SELECT event_id, user_id FROM events WHERE event_id NOT IN (SELECT doc_id FROM matches)")
    op("unseen_entities", lambda m, s, d: FIXTURES["e"].entities(s, d).join(m, "entity_id", "left_anti"), "SELECT entity_id, entity FROM ents WHERE entity_id NOT IN (SELECT entity_id FROM matches)")
    op("overlaps", lambda m, s, d: R.overlapping_pairs(m), ", a AS (SELECT doc_id, entity_id, start, (start + length - 1)::INT AS fin FROM matches) SELECT a.doc_id, a.entity_id AS a_entity, a.start AS a_start, a.fin AS a_end, b.entity_id AS b_entity, b.start AS b_start, b.fin AS b_end FROM a JOIN a b ON a.doc_id = b.doc_id AND a.entity_id < b.entity_id AND a.start <= b.fin AND b.start <= a.fin")
    op("intervals", lambda m, s, d: R.in_intervals(m, 8), "SELECT doc_id, entity_id, start, length, ((start - 1) // 8)::INT AS bucket FROM matches WHERE (start - 1) // 8 = (start + length - 2) // 8")
    op("length_join", lambda m, s, d: m.join(FIXTURES["e"].entities(s, d).select(F.col("entity_id").alias("other"), F.length("entity").alias("n")), F.abs(F.col("length") - F.col("n")) <= 1).groupBy("other").agg(F.count("*").alias("n_near")), "SELECT o.entity_id AS other, count(*) AS n_near FROM matches JOIN ents o ON abs(matches.length - o.n) <= 1 GROUP BY 1")
    op("asof", lambda m, s, d: R.last_event_before(ev(s, d, "event_id", "user_id", "ts").join(m.select(F.col("doc_id").alias("event_id")).distinct(), "event_id"), ev(s, d, "event_id", "user_id", "ts", "event_type").where("event_type = 'view'")), ", men AS (SELECT event_id, user_id, ts FROM events WHERE event_id IN (SELECT doc_id FROM matches)), v AS (SELECT * FROM events WHERE event_type = 'view') SELECT men.event_id, men.user_id, (SELECT max_by(v.event_id, v.ts) FROM v WHERE v.user_id = men.user_id AND v.ts < men.ts OR (v.user_id = men.user_id AND v.ts = men.ts)) AS before_id FROM men")
    op("entity_summary", lambda m, s, d: R.entity_summary(m), "SELECT entity_id, count(*) AS n, count(DISTINCT doc_id) AS n_docs, min(dist) AS min_dist, round(avg(dist), 6) AS avg_dist, count(*) FILTER (dist = 0) AS n_exact, min_by(doc_id, dist * 1000000 + doc_id) AS closest_doc, max(length) AS max_length FROM matches GROUP BY 1")
    op("histogram", lambda m, s, d: m.groupBy("dist", "length").agg(F.count("*").alias("n")), "SELECT dist, length, count(*) AS n FROM matches GROUP BY ALL")
    op("percentiles", lambda m, s, d: m.groupBy("entity_id").agg(F.expr("percentile(length, 0.5)").alias("median_length"), F.round(F.stddev_samp("length"), 6).alias("sd")), "SELECT entity_id, quantile_cont(length, 0.5)::DOUBLE AS median_length, round(stddev_samp(length), 6) AS sd FROM matches GROUP BY 1")
    op("span_lists", lambda m, s, d: m.groupBy("entity_id").agg(F.array_join(F.array_sort(F.collect_set("span")), ",").alias("spans")), "SELECT entity_id, string_agg(span, ',' ORDER BY span) AS spans FROM (SELECT DISTINCT entity_id, span FROM matches) GROUP BY 1")
    x = ", x AS (SELECT * FROM matches JOIN events ON doc_id = event_id)"
    mx = lambda m, s, d: m.join(ev(s, d, "event_id", "user_id", "event_type", "ts", "props"), F.col("doc_id") == F.col("event_id"))
    op("cube", lambda m, s, d: mx(m, s, d).cube("event_type", "dist").agg(F.count("*").alias("n"), F.grouping_id().cast("long").alias("level")), x + " SELECT event_type, dist, count(*) AS n, grouping(event_type, dist)::BIGINT AS level FROM x GROUP BY CUBE (event_type, dist)")
    op("rollup", lambda m, s, d: mx(m, s, d).rollup("event_type", "dist").agg(F.count("*").alias("n")), x + " SELECT event_type, dist, count(*) AS n FROM x GROUP BY ROLLUP (event_type, dist)")
    op("pivot", lambda m, s, d: R.by_distance(m, 1), "SELECT entity_id, count(*) FILTER (dist = 0) AS d0, count(*) FILTER (dist = 1) AS d1 FROM matches GROUP BY 1")
    op("best_per_document", lambda m, s, d: R.best_per_document(m), "SELECT doc_id, entity_id, start, length, span, dist, place::INT AS place FROM (SELECT *, row_number() OVER (PARTITION BY doc_id ORDER BY dist, start, entity_id, length) AS place FROM matches) WHERE place = 1")
    w = lambda: Window.partitionBy("entity_id").orderBy("doc_id", "start", "length")
    op("windows", lambda m, s, d: m.select("doc_id", "entity_id", "start", "length", F.rank().over(Window.partitionBy("entity_id").orderBy("dist")).alias("r"), F.dense_rank().over(Window.partitionBy("entity_id").orderBy("dist")).alias("dr"), F.ntile(4).over(w()).alias("quarter"), (F.col("doc_id") - F.lag("doc_id").over(w())).alias("gap"), F.lead("start").over(w()).alias("next_start")), "SELECT doc_id, entity_id, start, length, rank() OVER (PARTITION BY entity_id ORDER BY dist)::INT AS r, dense_rank() OVER (PARTITION BY entity_id ORDER BY dist)::INT AS dr, ntile(4) OVER w::INT AS quarter, doc_id - lag(doc_id) OVER w AS gap, lead(start) OVER w AS next_start FROM matches WINDOW w AS (PARTITION BY entity_id ORDER BY doc_id, start, length)")
    op("running", lambda m, s, d: m.select("doc_id", "entity_id", "start", "length", F.count("*").over(w().rowsBetween(Window.unboundedPreceding, 0)).alias("so_far"), F.count("*").over(Window.partitionBy("entity_id").orderBy("doc_id").rangeBetween(-50, 50)).alias("density")), "SELECT doc_id, entity_id, start, length, count(*) OVER (PARTITION BY entity_id ORDER BY doc_id, start, length ROWS UNBOUNDED PRECEDING) AS so_far, count(*) OVER (PARTITION BY entity_id ORDER BY doc_id RANGE BETWEEN 50 PRECEDING AND 50 FOLLOWING) AS density FROM matches")
    op("local_best", lambda m, s, d: R.local_best(m), f"SELECT {MATCH_COLUMNS} FROM matches m WHERE NOT EXISTS (SELECT 1 FROM matches b WHERE b.doc_id = m.doc_id AND b.entity_id = m.entity_id AND b.start <= m.start + m.length - 1 AND m.start <= b.start + b.length - 1 AND (b.dist, -b.length, b.start) < (m.dist, -m.length, m.start))")
    add("ops_select_best", lambda s, d: R.select_best(engine(1)(FIXTURES["e"].documents(s, d), FIXTURES["e"].entities(s, d)), "longest"))
    op("redact", lambda m, s, d: R.redacted(docs(s, d), R.best_per_document(m)), ", b AS (SELECT *, row_number() OVER (PARTITION BY doc_id ORDER BY dist, start, entity_id, length) AS place FROM matches) SELECT docs.doc_id, CASE WHEN start IS NULL THEN text ELSE left(text, start - 1) || '[entity]' || substring(text, start + length) END AS text FROM docs LEFT JOIN (SELECT * FROM b WHERE place = 1) b USING (doc_id)")
    op("top_documents", lambda m, s, d: m.groupBy("doc_id").agg(F.count("*").alias("n")).orderBy(F.desc("n"), "doc_id").limit(10), "SELECT doc_id, count(*) AS n FROM matches GROUP BY 1 ORDER BY 2 DESC, 1 LIMIT 10")
    op("except_exact", lambda m, s, d: m.select("doc_id", "entity_id").distinct().exceptAll(engine(0)(docs(s, d), FIXTURES["e"].entities(s, d)).select("doc_id", "entity_id").distinct()), "SELECT DISTINCT doc_id, entity_id FROM matches EXCEPT SELECT DISTINCT doc_id, entity_id FROM matches WHERE dist = 0")
    op("intersect_policies", lambda m, s, d: m.intersect(extract(docs(s, d), FIXTURES["e"].entities(s, d), 1, "weighted")).agg(F.count("*").alias("n")), "SELECT count(*) AS n FROM matches")
    op("union", lambda m, s, d: m.select("doc_id", "span").unionByName(ev(s, d, "event_id", "event_type").select(F.col("event_id").alias("doc_id"), F.col("event_type").alias("span"))).distinct(), "SELECT doc_id, span FROM matches UNION SELECT event_id, event_type FROM events")
    op("strings", lambda m, s, d: m.select("doc_id", "entity_id", "start", "length", F.reverse(F.upper("span")).alias("r"), F.translate("span", "aeiou", "*****").alias("t"), F.instr("span", "r").alias("i"), F.lpad("span", 12, ".").alias("p"), F.regexp_replace("span", "[^a-z]", "").alias("letters"), F.levenshtein("span", F.lit("error")).alias("lev")), "SELECT doc_id, entity_id, start, length, reverse(upper(span)) AS r, translate(span, 'aeiou', '*****') AS t, instr(span, 'r')::INT AS i, lpad(span, 12, '.') AS p, regexp_replace(span, '[^a-z]', '', 'g') AS letters, levenshtein(span, 'error')::INT AS lev FROM matches")
    op("dates", lambda m, s, d: mx(m, s, d).groupBy(F.date_trunc("week", "ts").alias("week"), F.hour("ts").alias("hour")).agg(F.count("*").alias("n")), x + " SELECT date_trunc('week', ts)::TIMESTAMP AS week, hour(ts)::INT AS hour, count(*) AS n FROM x GROUP BY ALL")
    op("numbers", lambda m, s, d: m.groupBy("entity_id").agg(F.round(F.sum(F.log1p("length")), 4).alias("lg"), F.round(F.covar_samp("start", "length"), 6).alias("cov"), F.sum(F.pmod(F.col("doc_id"), F.lit(7))).alias("mods"), F.max(F.greatest("start", "length")).alias("most")), "SELECT entity_id, round(sum(ln(1 + length)), 4) AS lg, round(covar_samp(start, length), 6) AS cov, sum(doc_id % 7)::BIGINT AS mods, max(greatest(start, length)) AS most FROM matches GROUP BY 1")
    op("json", lambda m, s, d: mx(m, s, d).select("doc_id", "entity_id", "start", "length", F.get_json_object("props", "$.k").cast("int").alias("k"), F.from_json("props", "k INT")["k"].alias("k2")), x + " SELECT doc_id, entity_id, start, length, (props->>'$.k')::INT AS k, (props->>'$.k')::INT AS k2 FROM x")
    op("arrays", lambda m, s, d: m.groupBy("doc_id").agg(F.array_sort(F.collect_list("length")).alias("a")).select("doc_id", F.aggregate("a", F.lit(0), lambda x, y: x + y).alias("total"), F.size(F.filter("a", lambda x: x > 5)).alias("n_long"), F.array_max("a").alias("most")), "SELECT doc_id, sum(length)::INT AS total, count(*) FILTER (length > 5)::INT AS n_long, max(length) AS most FROM matches GROUP BY 1")
    op("null_safe", lambda m, s, d: mx(m, s, d).select("doc_id", F.nullif("event_type", F.lit("view")).alias("k")).where(F.col("k").eqNullSafe(F.lit(None))).agg(F.count("*").alias("n")), x + " SELECT count(*) AS n FROM x WHERE nullif(event_type, 'view') IS NOT DISTINCT FROM NULL")
    op("case", lambda m, s, d: m.groupBy(F.when(F.col("dist") == 0, "exact").when(F.col("length") > 5, "long").otherwise("short").alias("kind")).agg(F.count("*").alias("n")), "SELECT CASE WHEN dist = 0 THEN 'exact' WHEN length > 5 THEN 'long' ELSE 'short' END AS kind, count(*) AS n FROM matches GROUP BY 1")
    add("ops_co_mentions", on("p", lambda d, e: R.co_mentions(B.exact_extract(d, e), 20)), brute_force_sql(FIXTURES["p"], 0) + ", m AS (SELECT DISTINCT doc_id, entity_id, start FROM matches) SELECT a.entity_id AS a_entity, b.entity_id AS b_entity, count(DISTINCT a.doc_id) AS n_docs FROM m a JOIN m b ON a.doc_id = b.doc_id AND a.entity_id < b.entity_id AND abs(a.start - b.start) <= 20 GROUP BY ALL")
    add("ops_grouping_languages", lambda s, d: R.grouping_sets(B.exact_extract(FIXTURES["l"].documents(s, d), FIXTURES["l"].entities(s, d)), load_table(s, d, "documents", ["doc_id", "lang", "source"])), ORACLES["exact_extract_l"].replace("SELECT doc_id, entity_id, start, length(entity)::INT AS length, entity AS span, 0 AS dist FROM plc WHERE", ", m AS (SELECT doc_id, entity_id FROM plc WHERE") + ") SELECT lang, source, count(*) AS n, grouping(lang, source)::BIGINT AS level FROM m JOIN documents USING (doc_id) GROUP BY CUBE (lang, source)")


def dictionary_files(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A dictionary written as CSV and read back."""
    path = scratch(spark, "dictionary")
    FIXTURES["s"].entities(spark, sf_dir).select("entity_id", "entity").write.option("header", True).option("ignoreLeadingWhiteSpace", False).option("ignoreTrailingWhiteSpace", False).csv(path)
    return read_dictionary(spark, path)


def match_files(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Matches written in buckets of entities and read back."""
    path = scratch(spark, "matches")
    x = FIXTURES["e"]
    write_matches(engine(1)(x.documents(spark, sf_dir), x.entities(spark, sf_dir)), path, 4)
    return spark.read.parquet(path).drop("bucket")


def _sources() -> None:
    p = FIXTURES["p"]
    add("product_notes", lambda s, d: p.documents(s, d), p.documents_sql)
    add("order_notes", lambda s, d: FIXTURES["c"].documents(s, d), FIXTURES["c"].documents_sql)
    add("link_lists", lambda s, d: FIXTURES["u"].documents(s, d), FIXTURES["u"].documents_sql)
    add("html_titles", lambda s, d: page_titles(load_table(s, d, "pages", ["page_id", "html"])), "SELECT page_id, regexp_extract(html, '<title>([^<]*)</title>', 1) AS title FROM pages")
    add("html_text", lambda s, d: html_to_text(load_table(s, d, "pages", ["page_id", "html"])).select("page_id", F.length("text").alias("n")))
    add("dictionary_files", dictionary_files, FIXTURES["s"].entities_sql)
    add("match_files", match_files, brute_force_sql(FIXTURES["e"], 1) + f"SELECT {MATCH_COLUMNS} FROM matches")
    add("vocabulary", lambda s, d: vocabulary(s, d).select("entity"), VOCABULARY_SQL)


_extraction()
_splits()
_weights()
_baselines()
_relational()
_sources()
for _name, (_query, _sql) in {**workload_queries(), **surface_queries(), **stream_queries()}.items():
    add(_name, _query, _sql)
