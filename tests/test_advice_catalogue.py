"""Whole axes: rows that earlier versions of the queries left out."""

import pytest
from pyspark.sql import functions as F


def test_fill_covers_every_conversation(spark, tmp_path):
    from gridslice import catalogue

    rows = spark.range(130).select(F.col("id").alias("conv_id"), F.lit(6).alias("turn"), F.lit("user").alias("role"), F.lit("abc").alias("text"))
    rows.write.parquet(f"{tmp_path}/conversations.parquet")
    found = {r.i0: r.n for r in catalogue.queries()["filter_fill"](spark, str(tmp_path)).collect()}
    assert found == {i: 3 for i in range(130)}


def test_stores_of_texts_make_no_row_per_character(spark, tmp_path):
    """The same bricks as from voxels, in every layout, and a row per text and brick at most on the way."""
    from gridslice.operators import store as stores
    from gridslice.plans.grid import GridSpec
    from gridslice.plans.layout import component_layout, hilbert_layout, lexicographic_layout, replicated_layout, zorder_layout
    from gridslice.sources.volumes import VOLUMES

    texts = [(0, "a short one"), (1, None), (2, ""), (3, "Zeichen über ASCII \U0001f600 hinaus " * 9), (9, "x" * 300)]
    spark.createDataFrame(texts, "doc_id long, text string").write.parquet(f"{tmp_path}/documents.parquet")
    volume = VOLUMES["text4"]
    extents = volume.extents(spark, str(tmp_path))
    rows, whole = volume.build(spark, str(tmp_path)).cache(), volume.texts(spark, str(tmp_path))
    held = stores._PLACED_AT_ONCE
    for number, layout in enumerate([component_layout(GridSpec("t", extents)), component_layout(GridSpec("t", extents, 3, exclusive="chunk")), zorder_layout(GridSpec("t", extents)), zorder_layout(GridSpec("t", extents), "common"), hilbert_layout(GridSpec("t", extents)), lexicographic_layout(GridSpec("t", extents)), replicated_layout(GridSpec("t", extents))]):
        stores._PLACED_AT_ONCE = held if number % 2 else 100
        found = stores.write_texts(whole, volume.inner, layout, f"{tmp_path}/texts{number}", "v")
        asked = stores.write(rows, layout, f"{tmp_path}/voxels{number}", ("v",))
        columns = stores.bricks(asked).columns
        assert sorted(map(str, stores.bricks(found).select(columns).collect())) == sorted(map(str, stores.bricks(asked).collect())), layout.name
        assert stores.place_texts(whole, volume.inner, layout).count() < rows.count() * (3 if layout.copies else 1) / 4
    stores._PLACED_AT_ONCE = held


@pytest.mark.parametrize("name", ["bounds", "class_counts", "class_share", "class_share_paper_shape", "combined_k", "combined_k2", "element_shape", "half_common_axis0", "half_exclusive_axis0"])
def test_queries_follow_their_table(spark, small, tmp_path, name):
    """Each answers from the rows that its table has when it is asked; equal to its SQL before and after they change."""
    import duckdb

    from gridslice import catalogue

    rows = spark.read.parquet(f"{small}/lineitem.parquet")
    found = []
    for some in (rows, rows.filter("l_orderkey % 16 = 5 and l_linenumber < 3 and l_quantity < 20")):
        some.write.mode("overwrite").parquet(f"{tmp_path}/lineitem.parquet")
        con = duckdb.connect()
        con.execute(f"create view lineitem as select * from '{tmp_path}/lineitem.parquet/*.parquet'")
        asked = con.execute(catalogue.oracle_sql()[name])
        names = [c[0] for c in asked.description]
        found.append(sorted(map(tuple, catalogue.queries()[name](spark, str(tmp_path)).select(*names).collect())))
        assert [pytest.approx(r) for r in sorted(asked.fetchall())] == found[-1]
    assert found[0] != found[1]
