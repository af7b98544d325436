import duckdb
import pytest

from isospark.plans import catalog

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
#: One of each kind, at the smallest scale; the driver compares all of them at the next.
SAMPLE = ["regime_order_price", "index_size_table", "compact_bricks_order_qty", "compact_nodes_vec_block", "placed_order_date", "two_list_right_order_qty", "active_index_order_date", "active_truncated_order_price", "io_blocks_index_vs_scan", "stripe_order_qty_p16", "balance_four_byte", "triangles_ship_cube", "mesh_arrow_ship_cube", "tets_line_tets", "work_per_disk_p", "step_sweep_16", "store_roundtrip", "overlap_order_date", "udtf_path", "session_intervals", "text_bytes_intervals"]


@pytest.mark.parametrize("name", SAMPLE)
def test_query_equals_oracle(spark, sf, name):
    con = duckdb.connect()
    for t in TABLES:
        con.execute(f"create view {t} as select * from '{sf}/{t}.parquet'")
    df = catalog.queries()[name](spark, sf)
    cols = sorted(df.columns)
    want = con.sql(f"select {', '.join(chr(34) + c + chr(34) for c in cols)} from ({catalog.oracle_sql()[name]})").fetchall()
    assert sorted(con.sql(catalog.oracle_sql()[name]).columns) == cols
    assert sorted(map(repr, map(tuple, df.select(*cols).collect()))) == sorted(map(repr, want))


def test_entry(spark):
    import __spark_entry__ as e

    assert e.entry(spark).count() > 0
    assert set(e.oracle_sql()) <= set(e.queries())


def test_output_sensitivity(spark, sf):
    """Triangles grow in proportion to active blocks over the isovalues."""
    r = catalog.queries()["linearity_triangles"](spark, sf).first()
    assert r.correlation > 0.9 and r.slope > 0
