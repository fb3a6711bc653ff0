"""Queries against DuckDB on the smallest tables: a selection that touches every part; bench and driver run the rest."""

import os

import duckdb
import pytest

import __spark_entry__ as entry

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
CHOSEN = ["shingle_records", "gram_sets_padded", "worked_examples", "size_plan", "exact_size_plan", "rule_table_counts", "compact_vectors", "bucket_stats", "record_matches", "quality_measures", "bloom_length_effect", "minhash_signatures", "string_functions", "missing_fields", "asof_registration", "stream_tumbling", "null_policy_pairs", "rule_tree_pairs", "rule_cnf_measures", "rule_not_pairs", "one_to_one", "dedupe_clusters", "bloom_pairs", "quality_minhash_prune_pl_voter", "quality_bloom_ph_bib", "quality_compact_ph_bib", "k_sweep", "quality_runs", "moving_rate", "interval_pairs", "incremental_link", "late_rows", "bad_rows", "partitioned_pairs", "or_union", "cnf_intersect", "cumulative_pc", "distance_entropy", "candidate_overlap", "allpairs_hamming", "collision_probability", "confidence_sizes", "embedding_bits", "table_counts", "threshold_transfer"]


def tidy(v):
    return round(v, 6) if isinstance(v, float) else v


@pytest.fixture(scope="module")
def duck(sf):
    c = duckdb.connect()
    for t in TABLES:
        p = f"{sf}/{t}.parquet"
        c.execute(f"create view {t} as select * from '{p + '/*.parquet' if os.path.isdir(p) else p}'")
    return c


@pytest.mark.parametrize("name", CHOSEN)
def test_query(spark, sf, duck, name):
    df = entry.queries()[name](spark, sf)
    cols = sorted(df.columns)
    got = sorted((tuple(map(tidy, r)) for r in df.select(*cols).collect()), key=repr)
    out = duck.execute(entry.oracle_sql()[name])
    at = [[d[0] for d in out.description].index(c) for c in cols]
    assert got == sorted((tuple(tidy(r[i]) for i in at) for r in out.fetchall()), key=repr)
    assert got


def test_entry(spark):
    assert entry.entry(spark).limit(1).count() == 1


def test_every_oracle_has_a_query():
    assert set(entry.oracle_sql()) <= set(entry.queries())


@pytest.mark.parametrize("name", ["bad_rows", "bloom_length_effect", "collision_probability", "confidence_sizes", "embedding_bits", "exact_size_plan", "rule_table_counts", "table_counts", "threshold_transfer", "worked_examples"])
def test_query_reads_a_given_table(spark, tmp_path, name):
    with pytest.raises(Exception, match="PATH_NOT_FOUND"):
        entry.queries()[name](spark, str(tmp_path)).collect()
