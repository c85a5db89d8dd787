import json

import pytest
from pyspark.sql import functions as F

from edgeveil.functions.noise import Noise
from edgeveil.functions import sqlsurface
from edgeveil.operators import estimators as est
from edgeveil.sources import graphs
from edgeveil.streaming import windows

EDGES = [(0, 0), (0, 3), (1, 2), (2, 3)]


def rows(g):
    return sorted(map(tuple, g.edges.collect()))


def test_sources_give_the_same_graph(spark, tmp_path):
    (tmp_path / "e.txt").write_text("% a comment\n" + "".join(f"{u + 1} {v + 1}\n" for u, v in [*EDGES, (0, 0), (9, 9)]))
    (tmp_path / "e.json").write_text("".join(json.dumps({"u": u, "v": v}) + "\n" for u, v in EDGES) + '{"u": null, "v": 1}\n')
    df = spark.createDataFrame([*EDGES, (7, 1)], "a long, b long")
    df.createOrReplaceTempView("some_edges")
    found = [
        graphs.from_edge_list(spark, str(tmp_path / "e.txt"), 3, 4), graphs.from_json(spark, str(tmp_path / "e.json"), 3, 4),
        graphs.graph_from_relation(df, "a", "b", 3, 4), graphs.from_catalog(spark, "some_edges", "a", "b", 3, 4, "a < 3"),
    ]
    assert all(rows(g) == EDGES for g in found)


def test_dense_ids(spark):
    names = spark.createDataFrame([(f"n{i:03d}",) for i in range(200)], "name string")
    got = {r["name"]: r["v"] for r in graphs.dense_ids(names).collect()}
    assert got == {f"n{i:03d}": i for i in range(200)}
    assert graphs.dense_ids(names.limit(0)).count() == 0


def test_sinks(spark, tmp_path):
    g = graphs.graph_from_relation(spark.createDataFrame(EDGES, "u long, v long"), "u", "v", 3, 4)
    noisy = est.randomize(g, 1.0, Noise(1))
    graphs.save_bucketed(noisy, "noisy_words", 4)
    assert spark.table("noisy_words").count() == 3
    plan = spark.table("noisy_words").alias("a").join(spark.table("noisy_words").alias("b").hint("merge"), "blk")._jdf.queryExecution().executedPlan().toString()
    assert "Exchange" not in plan
    spark.sql("DROP TABLE noisy_words")
    for w in ("a", "b"):
        graphs.save_runs(spark.createDataFrame([(1, 2.0)], "seed long, estimate double"), f"{tmp_path}/runs", w)
    assert sorted(r["workload"] for r in spark.read.parquet(f"{tmp_path}/runs").collect()) == ["a", "b"]


def test_table_functions(spark):
    sqlsurface.register(spark)
    spark.createDataFrame([(0, [1, 3])], "u long, held array<long>").createOrReplaceTempView("lists")
    got = spark.sql("SELECT v, bit FROM lists, LATERAL noisy_cells(held, 5, 40D, 1)").collect()
    assert {r["v"] for r in got if r["bit"]} == {1, 3} and len(got) == 5
    assert spark.sql("SELECT exact_choose_sum(w, 20) AS n FROM VALUES (100), (200) AS t(w)").first()["n"] == str(__import__("math").comb(100, 20) + __import__("math").comb(200, 20))
    assert spark.range(1).select(sqlsurface.normal_quantile(F.lit(0.975)).alias("z")).first()["z"] == pytest.approx(1.96, abs=1e-3)


def test_late_rows_are_dropped_and_counted(spark, tmp_path):
    stamp = lambda h: f"2024-01-{1 + h // 24:02d} {h % 24:02d}:00:00"
    for n, hours in enumerate(([1, 2, 50], [60], [3, 70])):  # the third hour comes two batches after the watermark has passed it
        data = [(h, stamp(h), 1, "view", 1.0, "{}") for h in hours]
        spark.createDataFrame(data, "event_id long, ts string, user_id long, event_type string, value double, props string").withColumn("ts", F.col("ts").cast("timestamp_ntz")).coalesce(1).write.parquet(f"{tmp_path}/in/part{n}")
    import os
    import shutil
    import time

    os.makedirs(f"{tmp_path}/events")
    for n in range(3):
        for f in sorted(os.listdir(f"{tmp_path}/in/part{n}")):
            if f.endswith(".parquet"):
                shutil.copy(f"{tmp_path}/in/part{n}/{f}", f"{tmp_path}/events/{n}.parquet")
                os.utime(f"{tmp_path}/events/{n}.parquet", (time.time() - 100 + n, time.time() - 100 + n))
    stream = windows.edge_stream(spark, f"{tmp_path}/events", files=1)
    out, progress = windows.to_table(windows.degrees(stream), "late")
    assert sum(r["events"] for r in out.collect()) == 2 and windows.late_rows(progress) == 1
