"""Functions for SQL users, the data source and the engine object."""

import pytest
from pyspark.sql import functions as F

from terratrace.engine import ProfileEngine
from terratrace.functions import udfs
from terratrace.functions.steps import ROOT2
from terratrace.model import Query, QueryOptions
from terratrace.sources import maps
from terratrace.sources.raster import TextRaster

W0 = Query("w0", ((-11.1, 1.0), (-81.7, ROOT2)), 10.0, 0.5, 100.0, 5.0)


def test_functions(spark):
    udfs.register_functions(spark)
    assert [tuple(r) for r in spark.sql("SELECT * FROM walk(1, 1, '674')").collect()] == [(0, 1, 1), (1, 2, 1), (2, 3, 2), (3, 3, 3)]
    row = spark.sql("SELECT step_length(1, 1) AS a, step_slope(3D, 1D, 2D) AS b, step_cost(1D, 1D, 2D, 1D, 10D, 5D) AS c").first()
    assert (row.a, row.b, row.c) == (ROOT2, 1.0, 0.1)
    got = spark.sql("SELECT s.* FROM profile_segments(array(named_struct('x', 1, 'y', 1, 'z', 3D), named_struct('x', 1, 'y', 2, 'z', 1D))) s").first()
    assert tuple(got) == (1, 2.0, 1.0)
    df = spark.createDataFrame([([1.0, 2.0], [0.5, 4.0]), ([1.0], [1.0, 2.0])], "u array<double>, q array<double>")
    a, b = [r.d for r in df.select(udfs.profile_distance("u", "q").alias("d")).collect()]
    assert a == 2.5 and b is None
    moves = spark.createDataFrame([("p", 207), ("p", 106)], "k string, m long")
    assert moves.groupBy("k").agg(udfs.shape_signature("m").alias("code")).first().code == "67"


def test_data_source(spark, tmp_path):
    spark.dataSource.register(TextRaster)
    (tmp_path / "r.txt").write_text("1: 1.0 2.0 -9999\n2: 3.0 -9999 4.0\n")
    rows = spark.read.format("text_raster").load(str(tmp_path)).collect()
    assert {(r.x, r.y): r.z for r in rows} == {(1, 1): 1.0, (1, 2): 2.0, (2, 1): 3.0, (2, 3): 4.0}


def test_engine(spark):
    e = ProfileEngine(spark).register_map("hill", maps.worked_example(spark))
    e.precompute("hill")
    want = {r.path_key for r in e.query("hill", [W0]).collect()}
    assert len(want) == 16
    assert {r.path_key for r in e.query("hill", [W0], QueryOptions()).collect()} == want
    for kind in ("index_full", "points", "enumerate"):
        assert {r.path_key for r in e.baseline(kind, "hill", W0).collect()} == want
    assert {r.path_key for r in e.baseline("index", "hill", W0).collect()} <= want
    assert [round(a, 2) for _, a, _ in e.model_trace("hill", W0)] == [2491.67, 3353.39]
    assert e.tile("hill", 4).count() == 4
    assert e.explain_query("hill", W0).where("phase = 1 AND i = 2").first().n == 4
    with pytest.raises(ValueError):
        e.baseline("nope", "hill", W0)
    assert e.query("hill", [W0]).select(F.size("pts")).first()[0] == 3
