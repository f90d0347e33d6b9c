"""Series from tables and files, stores, SQL functions."""

import numpy as np
import pytest
from pyspark.errors import PySparkException
from pyspark.sql import functions as F

from warpscan.functions import sql
from warpscan.operators import portions, search
from warpscan.plans import planner, results
from warpscan.sources import series as src
from warpscan.sources.binary import BinarySeries


def xs(df):
    return [r.x for r in df.orderBy("pos").collect()]


def test_positions_in_two_phases(spark):
    rows = spark.createDataFrame([(i * 40000, float(i)) for i in range(50)], "k long, v double").orderBy(F.rand(1))
    got = src.with_position(rows, src.SeriesSpec(["k"], "v"))
    assert xs(got) == [float(i) for i in range(50)]
    assert [r.pos for r in got.orderBy("pos").collect()] == list(range(1, 51))


def test_null_policies(spark):
    nan = float("nan")
    rows = spark.createDataFrame([(0, None), (1, 2.0), (2, nan), (3, None), (4, 8.0), (5, None)], "k long, v double")
    spec = lambda how: src.SeriesSpec(["k"], "v", nulls=how)
    assert xs(src.with_position(rows, spec("drop"))) == [2.0, 8.0]
    assert xs(src.with_position(rows, spec("forward_fill"))) == [2.0, 2.0, 2.0, 2.0, 8.0, 8.0]
    assert xs(src.with_position(rows, spec("linear"))) == [2.0, 2.0, 4.0, 6.0, 8.0, 8.0]
    assert xs(src.fill(spark.createDataFrame([("s", i + 1, v) for i, v in enumerate([None, 2.0, nan, None, 8.0, None])], "series_id string, pos long, x double"), "linear", run=2)) == [2.0, 2.0, 4.0, 6.0, 8.0, 8.0]
    with pytest.raises(PySparkException):
        src.with_position(rows, spec("error")).collect()


def test_sums_and_means_by_runs(spark):
    x = [1.0, 2.5, -3.0, 4.0, 0.25, 7.0]
    df = spark.createDataFrame([("s", i + 1, v) for i, v in enumerate(x)], "series_id string, pos long, x double")
    assert [r.total for r in src.prefix_sum(df, (F.col("x") * 100).cast("long"), run=2).orderBy("pos").collect()] == [int(v * 100) for v in np.cumsum(x)]
    assert xs(src.moving_mean(df, 3, run=2)) == pytest.approx([np.mean(x[i : i + 3]) for i in range(4)])
    w = src.walk(spark, 1000, seed=3, run=64)
    assert xs(w) == xs(src.walk(spark, 1000, seed=3)) and w.count() == 1000


def test_files_and_store(spark, tmp_path):
    x = np.round(np.random.default_rng(0).normal(size=300), 3)
    (tmp_path / "a.txt").write_text("\n".join(map(str, x)))
    (tmp_path / "a.csv").write_text("\n".join(f"{i},{v}" for i, v in enumerate(x)))
    (tmp_path / "a.json").write_text("\n".join(f'{{"pos": {i}, "x": {v}}}' for i, v in enumerate(x)))
    for kind in ("text", "csv", "json"):
        assert xs(src.read_values(spark, str(tmp_path / f"a.{'txt' if kind == 'text' else kind}"), kind)) == pytest.approx(x.tolist())
    x.astype("<f8").tofile(tmp_path / "a.bin")
    spark.dataSource.register(BinarySeries)
    blocks = spark.read.format("binary_series").option("path", str(tmp_path / "a.bin")).option("block_points", "64").option("n_max", "9").load()
    df = spark.createDataFrame([("file", i + 1, float(v)) for i, v in enumerate(x)], "series_id string, pos long, x double")
    assert sorted(map(tuple, blocks.select("block_id", "first_pos", "n_own", F.size("vals")).collect())) == sorted(map(tuple, portions.blocks(df, 9, 64).select("block_id", "first_pos", "n_own", F.size("vals")).collect()))
    portions.store(portions.blocks(df, 9, 64), str(tmp_path / "store"), 2)
    got = search.portioned(portions.load(spark, str(tmp_path / "store")), [("q", x[100:109].tolist())]).matches.first()
    assert (got.start, got.distance) == (101, 0.0)


def test_equal_order_keys_are_an_error(spark):
    df = spark.createDataFrame([(1, 2.0), (1, 3.0), (2, 4.0)], "t long, v double")
    with pytest.raises(Exception, match="equal order keys"):
        src.with_position(df, src.SeriesSpec(["t"], "v")).select("pos").collect()
    bad = spark.createDataFrame([(1, 2.0), (2, None)], "t long, v double")
    with pytest.raises(Exception, match="finite"):
        src.with_position(bad, src.SeriesSpec(["t"], "v")).select("pos").collect()


def test_sql_functions(spark):
    sql.register(spark)
    assert spark.sql("SELECT lb_envelope(array(1d,9d,3d), array(1d,3d,3d))").first()[0] == 6.0
    rows = spark.sql("SELECT closest_of(collect_list(named_struct('distance', d, 'series_id', s, 'start', p))) AS c FROM VALUES (2d, 'a', 5L), (1d, 'b', 9L), (1d, 'b', 4L) t(d, s, p)")
    assert tuple(rows.first().c) == (1.0, "b", 4)
    assert spark.sql("SELECT warp_distance(array(1d,2d,3d), array(1d,3d,3d))").first()[0] == 1.0
    assert spark.sql("SELECT size(warp_path(array(5d), array(2d)))").first()[0] == 1
    assert [tuple(r) for r in spark.sql("SELECT * FROM portions(10, 2, 2)").collect()] == [(0, 1, 5), (1, 5, 6)]
    assert spark.sql("SELECT sum(cost) FROM warp_path_rows(array(0d,4d), array(4d,0d))").first()[0] == 8.0
    spark.createDataFrame([("a", i, float(i % 5)) for i in range(20)], "series_id string, pos long, x double").createOrReplaceTempView("pts")
    assert spark.sql("SELECT start, distance FROM best_match(query => array(3d, 4d, 0d), points => TABLE(pts) PARTITION BY series_id ORDER BY pos)").first() == (4, 0.0)


def test_results(spark):
    m = spark.createDataFrame([("q", 1, "s", 3, 2)], "query_id string, rank int, series_id string, start long, length int")
    p = spark.createDataFrame([("s", i, float(i)) for i in range(1, 9)], "series_id string, pos long, x double")
    assert [(r.j, r.x) for r in results.points_of(m, p, bucket=2).orderBy("j").collect()] == [(1, 3.0), (2, 4.0)]
    left = spark.sql("SELECT id AS k, timestamp'2024-01-01' + make_interval(0,0,0,0,cast(id * 30 as int)) AS t FROM range(5)")
    right = spark.sql("SELECT id AS v, timestamp'2024-01-01 20:00:00' + make_interval(0,0,0,0,cast(id * 40 as int)) AS t FROM range(3)")
    assert {r.k: r.v for r in results.as_of(left, right, "t", ["v"]).collect()} == {0: None, 1: 0, 2: 1, 3: 1, 4: 2}
    assert planner.choose(10, 2, 1, 1, 1 << 20, 0.0).blocks >= 1
