"""Registered queries against their SQL in another engine, at the smallest scale."""

import os

import duckdb
import pytest

from mapweave import catalog

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
SQL = catalog.oracle_sql()


@pytest.fixture(scope="module")
def db(sf_dir):
    con = duckdb.connect()
    for t in TABLES:
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{sf_dir}/{t}.parquet'")
    return con


def rows_of(frame, columns):
    frame = frame[columns].astype(object)
    frame = frame.where(frame.notna(), None)
    return sorted(repr(tuple(float(v) if isinstance(v, (int, float)) and not isinstance(v, bool) else str(v) for v in r)) for r in frame.itertuples(index=False, name=None))


FEW = "users_week cells_week parts_month inflated series_fill_carry set_band haar sax_words pack_tile nodes_rect leaf_bundles inner_bundles contained_counts traverse_from_root traverse_prose_start traverse_as_printed zoom_ladder_accesses final_bands final_regions drill_down exact_summary search_rect_ts topk_ts join_hybrid coverage insert_batch asof_fill range_join stream_tumbling udtf_cover source_seriestree bundles_halved grid_clusters pattern_centroids rand_agreement cluster_cost session map_wide live_feed update_batch draw_mode purity read_costs late_data".split()
NAMES = sorted(SQL) if os.environ.get("ALL_QUERIES") else FEW


@pytest.mark.parametrize("name", NAMES)
def test_query(spark, sf_dir, db, name):
    mine, theirs = catalog.queries()[name](spark, sf_dir).toPandas(), db.execute(SQL[name]).df()
    columns = sorted(mine.columns)
    assert columns == sorted(theirs.columns)
    assert rows_of(mine, columns) == rows_of(theirs, columns)


def test_entry(spark):
    import __spark_entry__ as entry

    assert entry.entry(spark).count() > 0
    assert set(entry.oracle_sql()) <= set(entry.queries())


def test_nothing_imports_the_optional_part():
    root = os.path.dirname(os.path.abspath(catalog.__file__))
    for folder, _, names in os.walk(root):
        if os.path.basename(folder) != "llm":
            for n in names:
                if n.endswith(".py"):
                    with open(os.path.join(folder, n)) as f:
                        assert "mapweave.llm" not in f.read()
