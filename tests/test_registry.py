"""Registered queries against their SQL in DuckDB, on the smallest tables."""

import duckdb
import pytest

from farcell.plans import catalog
from farcell.sources.points import TABLES

KEYS = ("furthest_neighbor", "cell_constraints", "point_in_hull", "pack_pages", "page_directory", "cell_range_query", "cell_count", "apply_updates", "mono_hull_cell", "mono_batch", "mono_by_group", "hull", "kernel_hull", "delta_delete_corner", "far_vertex_pruned", "bi_cell", "bi_census", "rated_census", "owned_dd", "bi_batch", "census_rollup", "join_asof", "join_interval", "win_session", "fn_json", "io_pages_bi", "w_ratio_area", "mono_hull_cell_approx", "mono_policy_progressive", "mono_policy_kernel", "bi_policy_scan", "bi_cell_equals_full", "delete_each_corner", "progressive_bounded", "kernel_sizes", "w_approx", "w_bi_area", "owned_cosine", "hull_apply_batch", "hull_apply_runs")


@pytest.fixture(scope="module")
def duck(sf):
    con = duckdb.connect()
    for t in TABLES:
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{sf}/{t}.parquet'")
    return con


@pytest.mark.parametrize("key", KEYS)
def test_query_equals_sql(spark, sf, duck, key):
    df = catalog.queries()[key](spark, sf)
    columns = sorted(df.columns)
    found = duck.execute(catalog.oracle_sql()[key])
    names = [d[0] for d in found.description]
    assert sorted(names) == columns
    want = sorted(str([row[names.index(c)] for c in columns]) for row in found.fetchall())
    assert sorted(str(list(r)) for r in df.select(*columns).collect()) == want


def test_every_key_has_sql_or_is_known_to_have_none():
    assert set(catalog.queries()) - set(catalog.oracle_sql()) == {"agg_approx_distinct"}


def test_library_stands_without_the_training_data_operators():
    import pathlib

    root = pathlib.Path(catalog.__file__).parents[1]
    own = [p for p in root.rglob("*.py") if "llm" not in p.parts]
    assert own and not any("farcell.llm" in p.read_text() or "corpus_pipeline" in p.read_text() for p in own)
