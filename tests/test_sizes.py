"""What a query finds does not depend on the name of the folder that it reads."""

import os

import pytest

from trajcrowd.plans import catalogue, fixtures, workloads

SOURCE = "/root/testdata/sf0.01"
#: Queries that once had other thresholds where the folder was named sf0.1.
SAME = ["affect_candidates", "cluster_cells", "all_crowds_count", "bit_signatures", "border_nearest", "border_none", "closed_crowds_sql", "closed_crowds_sweep", "cluster_members", "edges_cell_cover_joins", "edges_centroid", "edges_directed", "edges_mbr_gap", "edges_mbr_side", "worked_example_7", "closed_crowds", "gatherings_split_bits"]


def rows(df):
    return sorted(map(tuple, df.collect()), key=str)


@pytest.fixture(scope="module")
def renamed(tmp_path_factory):
    """The tables of sf0.01 under the names of the other sizes."""
    root = tmp_path_factory.mktemp("sizes")
    for name in ("sf0.1", "sf0.001"):
        os.symlink(SOURCE, root / name)
    return root


def test_one_grid_for_every_name(spark, renamed):
    fixture, p = fixtures.main_plane(SOURCE)
    want = rows(fixture.positions(spark, SOURCE))
    for name in ("sf0.1", "sf0.001"):
        assert fixtures.main_plane(str(renamed / name)) == (fixture, p)
        assert rows(fixture.positions(spark, str(renamed / name))) == want


def test_no_query_asks_for_the_size(renamed):
    assert not any(hasattr(m, f) for m in (catalogue, workloads) for f in ("events_plane", "size_of"))
    for name in ("sf0.1", "sf0.001"):
        assert fixtures.venue_visits(str(renamed / name)) == fixtures.venue_visits(SOURCE)


def test_tables_of_two_grids_are_kept_apart(spark):
    six, twelve = (fixtures.Fixture("events_plane", g) for g in (fixtures.SIX_HOURS, fixtures.TWELVE_HOURS))
    assert six.positions(spark, SOURCE).where("tick >= 60").count() > 0
    assert twelve.positions(spark, SOURCE).where("tick >= 60").count() == 0


@pytest.mark.parametrize("name", SAME)
def test_same_rows_as_its_sql_under_another_name(spark, renamed, name):
    duckdb = pytest.importorskip("duckdb")
    db = duckdb.connect()
    db.execute(f"CREATE VIEW events AS SELECT * FROM '{SOURCE}/events.parquet'")
    want = sorted(map(tuple, db.execute(catalogue.oracle_sql()[name]).fetchall()), key=str)
    assert want
    assert rows(catalogue.queries()[name](spark, str(renamed / "sf0.1"))) == want
