"""Queries against their DuckDB statements on the smallest tables, as the driver does on larger ones."""

import os

import duckdb
import pytest

import __spark_entry__ as entry
from dupforge.plans import registry

CHECKED = "q_snapshot_novelty_year q_regime_statistics q_regime_statistics_reg q_cluster_sizes_all q_status_profile q_fill_rates q_plausibility_pairs q_plausibility_clusters q_entropy_weights q_heterogeneity_pairs q_singleton_profile q_pair_profile q_band_mid q_snm_candidates q_pairs_completeness q_as_of_version q_publish_version q_insert_map q_similarity_as_of q_split_unsound q_stream_novelty q_stream_tumbling q_rollup_year q_scan_tsv_roundtrip q_customize".split()


@pytest.fixture(scope="module")
def duck(small_dir):
    c = duckdb.connect()
    for f in os.listdir(small_dir):
        c.execute(f"create view {f.split('.')[0]} as select * from '{small_dir}/{f}'")
    return c


def _rows(rows, order):
    return sorted((tuple(round(r[i], 6) if isinstance(r[i], float) else r[i] for i in order) for r in rows), key=repr)


@pytest.mark.parametrize("name", CHECKED)
def test_oracle(spark, duck, small_dir, name):
    df = entry.queries()[name](spark, small_dir)
    want = duck.sql(registry.oracle_sql()[name])
    assert set(df.columns) == set(want.columns)
    names = sorted(df.columns)
    assert _rows(df.collect(), [df.columns.index(n) for n in names]) == _rows(want.fetchall(), [want.columns.index(n) for n in names])


def test_registry():
    assert len(registry.queries()) > 100 and set(registry.oracle_sql()) <= set(registry.queries())


def test_entry(spark):
    got = {r.regime: r for r in entry.entry(spark).collect()}
    assert (got["none"].n_records, got["none"].n_pairs, got["none"].max_size) == (10_335, 393_437, 132)
    assert (got["exact"].n_records, got["trimmed"].n_records, got["person"].n_records) == (2_299, 1_796, 638)
