"""Inputs on which queries once differed from their SQL, or did not finish: odd values and tables grown past a limit."""

import duckdb
import pytest

from farcell.plans import catalog
from farcell.sources.points import TABLES


def rows_of(con, sql):
    found = con.execute(sql)
    names = [d[0] for d in found.description]
    order = sorted(range(len(names)), key=names.__getitem__)
    return sorted(str([r[i] for i in order]) for r in found.fetchall())


@pytest.fixture
def differs(spark, sf, tmp_path):
    """Tables of sf with some replaced by SQL over them; compares a query with its own SQL there."""

    def run(key, **replaced):
        con = duckdb.connect()
        for t in TABLES:
            source = f"SELECT * FROM '{sf}/{t}.parquet'"
            con.execute(f"COPY ({replaced[t].format(t=f'({source})') if t in replaced else source}) TO '{tmp_path}/{t}.parquet' (FORMAT parquet)")
            con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{tmp_path}/{t}.parquet'")
        df = catalog.queries()[key](spark, str(tmp_path))
        assert sorted(str(list(r)) for r in df.select(*sorted(df.columns)).collect()) == rows_of(con, catalog.oracle_sql()[key])

    return run


def test_sessions_end_at_the_very_gap_and_keep_rows_of_no_time(differs):
    differs("win_session", events="""SELECT * REPLACE (CASE WHEN event_id % 50 = 7 THEN NULL ELSE TIMESTAMP '2023-12-30 00:00:00.25' + to_days((event_id % 9)::INTEGER) + to_milliseconds(event_id % 3) END AS ts) FROM {t}
QUALIFY row_number() OVER (PARTITION BY user_id, event_id % 9 ORDER BY event_id) = 1""")


def test_a_corner_nearly_on_an_edge_has_a_cell_far_outside(differs):
    # the lattice places (2, 0), (1, 4166), (0, 8333) of one side: the circle through them has a radius of some 10^10
    differs("far_diagram", supplier="""SELECT s_suppkey, s_name, CASE s_suppkey % 4 WHEN 0 THEN -999.78 WHEN 1 THEN -999.89 WHEN 2 THEN -1000.0 ELSE 10000.0 END AS s_acctbal,
CASE s_suppkey % 4 WHEN 3 THEN 12 ELSE s_suppkey % 4 END::INTEGER AS s_nationkey FROM {t}""")


def test_every_corner_of_a_flat_hull_owns_something(spark):
    from farcell.operators.owned import far_diagram

    places = [(1, 0, 0), (2, 100_000, 0), (3, 50_000, -1), (4, 50_000, 100_000)]
    rows = {r.owner: r for r in far_diagram(spark.createDataFrame(places, "pid long, x long, y long")).collect()}
    assert set(rows) == {1, 2, 3, 4} and rows[3].y0 > 1_000_000_000


@pytest.mark.parametrize("key", ("pack_pages", "page_directory", "cell_range_query", "cell_count"))
def test_exact_ranks_of_sets_over_one_task(differs, monkeypatch, key):
    from farcell.operators import pages

    monkeypatch.setattr(pages, "RANK_ROWS", 100)
    differs(key, orders="SELECT * REPLACE (CASE WHEN o_orderkey % 3 = 0 THEN 1000.0 ELSE o_totalprice END AS o_totalprice) FROM {t}")


# three copies of each place, so that ties and twins are met
COPIES = {
    "customer": "SELECT t.* REPLACE (c_custkey + i * 1000 AS c_custkey) FROM {t} t, (SELECT unnest([0, 1, 2]) AS i) c",
    "supplier": "SELECT t.* REPLACE (s_suppkey + i * 100 AS s_suppkey) FROM {t} t, (SELECT unnest([0, 1, 2]) AS i) c",
}
PAIRED = ("furthest_neighbor", "mono_brute", "mono_brute_early", "bi_brute", "bi_brute_disk", "owners_are_corners", "join_lateral_furthest", "win_rank", "win_ties", "sql_bi_owned", "early_stop_work")


@pytest.mark.parametrize("key", PAIRED)
def test_pairs_with_ends_of_lines_alone_on_copies(differs, key):
    differs(key, **COPIES)


def test_rivals_are_the_ends_of_their_lines(spark):
    from farcell.operators import owned

    grid = spark.range(10_000).selectExpr("id AS pid", "id div 10 AS x", "id % 10 AS y")
    assert owned._rival_places(grid).count() == 20


@pytest.mark.parametrize("key", ("owned_dd", "owned_l1", "owned_linf", "owned_cosine"))
def test_metrics_on_copies_in_several_parts(differs, monkeypatch, key):
    from farcell.operators import owned

    monkeypatch.setattr(owned, "BROADCAST_ROWS", 400)
    monkeypatch.setattr(owned, "PAIRS", 100_000)
    differs(key, embeddings="SELECT t.* REPLACE (vec_id + i * 100000 AS vec_id) FROM {t} t, (SELECT unnest([0, 1]) AS i) c")


@pytest.mark.parametrize("key", ("w_approx", "w_mono_map"))
def test_ids_of_lineitem_beyond_64_bits(spark, sf, tmp_path, key):
    """The SQL's own ids overflow there, so it is run on the small keys: neither counts nor shares depend on them."""
    con = duckdb.connect()
    for t in TABLES:
        source = f"SELECT * FROM '{sf}/{t}.parquet'"
        con.execute(f"CREATE VIEW {t} AS {source}")
        if t == "lineitem":
            source = f"SELECT * REPLACE (l_orderkey + 3000000 AS l_orderkey) FROM ({source})"
        con.execute(f"COPY ({source}) TO '{tmp_path}/{t}.parquet' (FORMAT parquet)")
    df = catalog.queries()[key](spark, str(tmp_path))
    assert sorted(str(list(r)) for r in df.select(*sorted(df.columns)).collect()) == rows_of(con, catalog.oracle_sql()[key])
