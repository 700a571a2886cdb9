from netknn import catalog


def test_analysis_follows_the_line_items(spark, tmp_path):
    rows = [(2.0, 4, 0.05), (2.0, 4, 0.05), (10.0, 1, 0.1)]
    spark.createDataFrame(rows, "l_quantity double, l_linenumber int, l_discount double").write.parquet(f"{tmp_path}/lineitem.parquet")
    grid, strides, mixed = (catalog.QUERIES[f"analysis_{q}"](spark, str(tmp_path)).collect() for q in ("grid", "equal_storage", "mixed"))
    assert sorted((r["alpha"], r["beta"], r["h"], r["bound"]) for r in grid) == [(2.0, 4.0, 1.6, 1.0), (10.0, 1.0, 1.0, 0.25)]
    assert sorted((r["alpha"], r["stride"]) for r in strides) == [(2.0, 6.0), (2.0, 9.0), (10.0, 6.0), (10.0, 9.0)]
    assert sorted((r["alpha"], r["p"]) for r in mixed) == [(2.0, 0.5), (10.0, 1.0)]
