import duckdb
import pytest

import __spark_entry__ as entry
from dictspan.plans import registry

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
SAMPLE = ["split_even_c", "posting_lists_c", "sorted_remainders_c", "candidates_weighted_e", "weights_shared_automaton_e", "split_cost_pruned_e2", "weights_shared_walk_e", "hit_candidates_e", "gram_q2_e_tau2", "neighborhood_e_tau2", "neighborhood_s_tau2", "gram_q3_s_tau2", "extract_even_shared_lp", "dictionary_files", "match_files", "search_join_s", "extract_even_shared_e", "ops_local_best", "ops_asof", "ops_redact", "stream_extract_e", "stream_sliding", "stream_state", "sql_lateral_extract_e", "sql_band_distances", "span_counts_e"]


@pytest.fixture(scope="module")
def duck(tiny):
    con = duckdb.connect()
    for t in TABLES:
        con.sql(f"CREATE VIEW {t} AS SELECT * FROM '{tiny}/{t}.parquet'")
    return con


def test_names(spark):
    assert set(entry.oracle_sql()) <= set(entry.queries())
    assert len(registry.QUERIES) > 150


def test_flagship(spark):
    assert entry.entry(spark).count() > 0


@pytest.mark.parametrize("name", SAMPLE)
def test_query_equals_sql(spark, duck, tiny, name):
    got = registry.QUERIES[name](spark, tiny)
    columns = sorted(got.columns)
    got = sorted((tuple(r) for r in got.select(*columns).collect()), key=str)
    rel = duck.sql(registry.ORACLES[name])
    at = [rel.columns.index(c) for c in columns]
    assert got == sorted((tuple(r[i] for i in at) for r in rel.fetchall()), key=str)
