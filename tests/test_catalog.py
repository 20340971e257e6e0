"""A sample of the catalogue against its DuckDB twins at the smallest scale; the driver compares all of it."""

import math

import duckdb
import pytest

import __spark_entry__ as entry

SF = "/root/testdata/sf0.001"
TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
SAMPLE = """edges_single_hop edges_mixed downloads_attributed job_characteristics edge_hardness obs4_cross_org obs6_load_shift closure_share
closure_windowed_pushed closure_slabs aggregate_value value_decay value_convergence zipf_fit arrival_sweep ttd_accuracy efficiency_adhoc
utilisation_series stream_online_edges j_range a_grouping_sets w_rank_family""".split()


def plain(v):
    if isinstance(v, float):
        return None if math.isnan(v) else round(v, 6)
    return tuple(map(plain, v)) if isinstance(v, (list, tuple)) else v


@pytest.mark.parametrize("name", SAMPLE)
def test_equals_its_twin(spark, name):
    con = duckdb.connect()
    for t in TABLES:
        con.sql(f"create view {t} as select * from '{SF}/{t}.parquet'")
    df = entry.queries()[name](spark, SF)
    want = con.sql(entry.oracle_sql()[name])
    columns = sorted(df.columns)
    assert columns == sorted(want.columns)
    got = sorted(repr(tuple(plain(r[c]) for c in columns)) for r in df.collect())
    at = [want.columns.index(c) for c in columns]
    assert got == sorted(repr(tuple(plain(r[i]) for i in at)) for r in want.fetchall())


def test_entry_and_names(spark):
    assert entry.entry(spark).count() > 0
    assert set(entry.oracle_sql()) <= set(entry.queries())


def test_a_study_is_made_once_and_again_after_cleaning(spark, tmp_path):
    import shutil

    from jobdag.catalog.base import study
    from jobdag.storage import clean, exists

    sf = str(tmp_path / "sf")
    shutil.copytree("/root/testdata/sf0.001", sf)
    one = study(spark, sf)
    n = one.edges.count()
    assert study(spark, sf) is one and one.edges is one.edges
    assert clean(spark) > 0 and not exists(spark, one.mark)
    two = study(spark, sf)
    assert two is not one and two.edges.count() == n
    shutil.copy("/root/testdata/sf0.01/events.parquet", f"{sf}/events.parquet")
    assert study(spark, sf).edges.count() > n
