"""Queries against their SQL twins on the smallest tables; OBSCURA_ALL=1 runs every one."""

import os

import duckdb
import pytest

import __spark_entry__ as entry
from obscura import registry

SF = "/root/testdata/sf0.001"
TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
entry._load()
SOME = (
    "vocabulary first_sense paths_lexical paths_closure volumes_geo volumes_dag node_entropy_corpus sensitive_patterns sensitive_content problems phrase_terms "
    "min_domain_brute min_domain_relational min_cost_dominance multistep_d2 hillclimb least_upper_start render_generalised utility_cosine bound_certificate "
    "unlink_greedy k_anonymous_full_domain generalise_customers join_interval join_asof agg_grouping_sets win_range_frame roundtrip_csv sink_partitioned_roundtrip "
    "datasource_tree edges_contact wl_cost_quality sanitize_documents link_count wl_k_anonymity stream_late stream_sanitize stream_session similar_pairs_kept udtf_neighbours join_lateral max_posterior_corpus least_upper_repair stream_dedup stream_interval_join udf_sql_functions worked_examples chooser_min_cost"
).split()
NAMES = sorted(registry.ORACLES) if os.environ.get("OBSCURA_ALL") else SOME


@pytest.fixture(scope="module")
def duck():
    c = duckdb.connect()
    for t in TABLES:
        c.sql(f"create view {t} as select * from '{SF}/{t}.parquet'")
    return c


@pytest.mark.parametrize("name", NAMES)
def test_query_equals_its_twin(spark, duck, name):
    df = registry.QUERIES[name](entry._ready(spark), SF)
    cols = sorted(df.columns)
    got = sorted((tuple(r[c] for c in cols) for r in df.collect()), key=repr)
    rel = duck.sql(registry.ORACLES[name])
    assert sorted(rel.columns) == cols
    at = [rel.columns.index(c) for c in cols]
    assert got == sorted((tuple(r[i] for i in at) for r in rel.fetchall()), key=repr)


def test_every_query_has_a_twin_or_is_listed():
    without = set(registry.QUERIES) - set(registry.ORACLES)
    assert without <= {"volumes_dag_sketch", "min_domain_prune_counts", "min_cost_prune_counts", "min_cost_corpus", "wl_nodes"}
