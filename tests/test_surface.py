import subprocess
import sys
from pathlib import Path

import numpy as np
import pytest
from pyspark.sql import functions as F

from paretofold import queries, sqlsurface
from paretofold.functions.relation import array_dominates
from paretofold.functions.space import Scaling, Space
from paretofold.operators import relatives
from paretofold.operators.core import shard_core, site_core
from paretofold.plans import ledger, planner
from paretofold.plans.overlay import random_overlay, spanning_tree
from paretofold.sources import datagen
from paretofold.streaming import MovingFronts, StreamingCores, front_by_session, front_by_window

SPACE = Space("x0", "x1", "x2")
ROOT = Path(__file__).resolve().parent.parent


def ids(df):
    return sorted(r[0] for r in df.select("id").collect())


def test_a_stream_in_any_batches_gives_the_batch_cores(spark, tmp_path):
    rows = datagen.grid(spark, 600, 3, side=6, per_shard=50, per_site=3)
    for i in range(3):
        rows.where(F.col("id") % 3 == i).coalesce(1).write.mode("append").parquet(str(tmp_path / "in"))
    bound = SPACE.bind(rows)
    scaling = Scaling.bounds(bound, SPACE)
    target = StreamingCores(SPACE, scaling, str(tmp_path / "cores"))
    stream = spark.readStream.schema(rows.schema).option("maxFilesPerTrigger", 1).parquet(str(tmp_path / "in"))
    got = target.run(stream, str(tmp_path / "state"))
    want = ids(site_core(shard_core(bound, SPACE, scaling), SPACE, scaling))
    assert ids(got) == want and target.store(spark).manifest["version"] == 3
    target.admit(rows, 0)  # a batch that comes again
    assert ids(target.store(spark).read()) == want and target.store(spark).manifest["version"] == 3


def test_a_new_driver_goes_on_from_what_is_written(spark, tmp_path, monkeypatch):
    rows = datagen.grid(spark, 600, 3, side=6, per_shard=50, per_site=3)
    bound, path = SPACE.bind(rows), str(tmp_path / "cores")
    scaling = Scaling.bounds(bound, SPACE)
    want = ids(site_core(shard_core(bound, SPACE, scaling), SPACE, scaling))
    parts = [rows.where(F.col("id") % 4 == i) for i in range(4)]
    StreamingCores(SPACE, scaling, path).admit(parts[0], 0)
    with monkeypatch.context() as broken:  # dies between data and manifest
        broken.setattr("paretofold.sources.corestore.write_manifest", lambda *a: 1 / 0)
        with pytest.raises(ZeroDivisionError):
            StreamingCores(SPACE, scaling, path).admit(parts[1], 1)
    monkeypatch.setattr("paretofold.sources.corestore.LAYERS", 2)
    for k in (0, 1, 1, 2):
        StreamingCores(SPACE, scaling, path).admit(parts[k], k)
    last = StreamingCores(SPACE, scaling, path)
    last.admit(rows.limit(0), 3)
    last.admit(parts[3], 4)
    store = last.store(spark)
    assert ids(store.read()) == want and store.manifest["batch"] == 4 and len(store.manifest["layers"]) <= 2
    assert ids(store.read(sites=[1])) == ids(store.read().where("site_id = 1"))


def test_fronts_of_windows(spark):
    rows = spark.createDataFrame([(i, f"2024-01-0{1 + i // 3} 0{i % 3}:00:00", float(i % 4), float(-i)) for i in range(9)], "id int, at string, x double, y double").withColumn("at", F.col("at").cast("timestamp"))
    space = Space("x", "y")
    daily = front_by_window(space.bind(rows), space, ["x", "y"], "at", "1 day")
    assert ids(daily) == [0, 1, 2, 4, 5, 8]
    assert daily.select("pane").distinct().count() == 3
    sliding = front_by_window(space.bind(rows), space, ["x", "y"], "at", "2 days", "1 day")
    assert sliding.select("pane").distinct().count() == 4
    sessions = front_by_session(space.bind(rows.withColumn("user", F.lit(1))), space, ["x", "y"], "at", "user", "2 hours")
    assert ids(sessions) == ids(daily)


def test_late_rows_are_counted_and_left_out(spark, tmp_path):
    space = Space("x", "y")
    kind = "id int, at string, x double, y double"
    make = lambda rows: spark.createDataFrame(rows, kind).withColumn("at", F.col("at").cast("timestamp"))
    fronts = MovingFronts(space, Scaling.identity(), ["x", "y"], "at", "1 day", "12 hours", str(tmp_path / "panes"))
    fronts.admit(make([(1, "2024-01-01 05:00:00", 2.0, 2.0), (2, "2024-01-02 20:00:00", 1.0, 1.0)]), 0)
    fronts.admit(make([(3, "2024-01-01 06:00:00", 0.0, 0.0), (4, "2024-01-02 09:00:00", 0.0, 5.0), (5, "2024-01-02 10:00:00", 9.0, 9.0)]), 1)
    fronts.admit(make([(9, "2024-01-02 10:00:00", 0.0, 0.0)]), 1)
    assert fronts.state(spark)["late"] == 1 and ids(fronts.fronts(spark)) == [1, 2, 4] and ids(fronts.final(spark)) == [1]


def test_sql_surface(spark):
    sqlsurface.register(spark)
    spark.createDataFrame([(1, "a", 1.0, 2.0), (2, "a", 2.0, 1.0), (3, "a", 2.0, 2.0), (4, "b", 9.0, 9.0), (5, "b", 9.0, 9.0)], "id int, g string, x double, y double").createOrReplaceTempView("points")
    assert ids(spark.sql("SELECT * FROM front_of(TABLE(points) PARTITION BY (g), 'x,y')")) == [1, 2, 4, 5]
    assert {r[0]: r[1] for r in spark.sql("SELECT g, front_agg(x, y) FROM points GROUP BY g").collect()} == {"a": [1.0, 2.0, 2.0, 1.0], "b": [9.0, 9.0]}
    assert spark.sql("SELECT dominates_arr(array(1d, 2d), array(1d, 3d)), reach_arr(array(1d, 3d))").first() == (True, 3.0)
    assert not spark.range(1).select(array_dominates(F.array(F.lit(1.0)), F.array(F.lit(1.0))).alias("d")).first()["d"]
    with pytest.raises(Exception, match="no column"):
        spark.sql("SELECT * FROM front_of(TABLE(points), 'z')").collect()


def test_relatives(spark):
    space = Space("x", "y")
    rows = space.bind(spark.createDataFrame([(1, 1.0, 1.0), (2, 2.0, 2.0), (3, 2.0, 2.0), (4, 0.0, 3.0)], "id int, x double, y double"))
    assert {(r["id"], r["layer"]) for r in relatives.layers(rows, space, ["x", "y"], 3).select("id", "layer").collect()} == {(1, 1), (4, 1), (2, 2), (3, 2)}
    assert {(r[0], r[1]): r[3] for r in relatives.dominance_count(rows, space, ["x", "y"]).collect()} == {(1.0, 1.0): 2, (2.0, 2.0): 0, (0.0, 3.0): 0}
    assert ids(relatives.top_by_reach(rows, space, ["x", "y"], Scaling.identity(), 2, ["id"])) == [1, 2]
    left = spark.createDataFrame([(1, "k", 5), (2, "k", 1), (3, "z", 9)], "id int, key string, t int")
    right = spark.createDataFrame([("k", 2, 20.0), ("k", 5, 50.0)], "key string, t int, v double")
    assert {r["id"]: r["v"] for r in relatives.as_of(left, right, "key", "t", ["v"]).collect()} == {1: 50.0, 2: None, 3: None}


def test_plans_explain_themselves(spark):
    rows = SPACE.bind(datagen.grid(spark, 500, 3, side=4).withColumn("x1", F.lit(7.0)))
    plan = planner.choose(rows, SPACE, ["x0", "x1", "x2", "x0"])
    assert plan.dims == ("x0", "x2") and plan.strategy == "two"
    text = planner.explain_front(rows, SPACE, ["x0", "x1"])
    assert "one" in text and "constant" in text


def test_network_model():
    tree = {0: (None, 0), 1: (0, 1), 2: (1, 2)}
    scan, sent = {0: 10.0, 1: 20.0, 2: 30.0}, {0: 5, 1: 4, 2: 3}
    arrive = ledger.arrivals(tree, scan, "relayed", 1.0)
    assert arrive == {0: 0.0, 1: 11.0, 2: 32.0}
    assert ledger.arrivals(tree, scan, "origin", 1.0) == {0: 0.0, 1: 11.0, 2: 12.0}
    total, path, hops = ledger.model(tree, scan, sent, {0: 1.0}, policy="none", merge="central", k=2)
    assert hops == 4 + 2 * 3 and path == 31.0
    # site 2's 3 rows: 32 bytes each over two links, the second after site 1's own
    assert abs(total - (30 + 2 * 3 * 32 / 4096 * 1000 + 4 * 32 / 4096 * 1000 * 0 + 1)) < 1e-6
    slow, _, relayed = ledger.model(tree, scan, {1: 4, 2: 3}, {}, policy="none", merge="relayed", k=2)
    assert relayed == 7 and slow == 30 + 7 * 32 / 4096 * 1000


@pytest.mark.parametrize("degree", [2, 4, 7])
def test_overlays_are_connected(degree):
    links = random_overlay(range(30), degree)
    assert len(spanning_tree(links, 5, range(30))) == 30
    assert len(links) == max(30, 30 * degree // 2)
    assert random_overlay([1], 4) == [] and spanning_tree([], 1, [1]) == {1: (None, 0)}


def test_nothing_else_needs_the_training_data_operators():
    code = "import sys; sys.modules['paretofold.llm'] = None\nimport __spark_entry__ as e\nnames = e.queries()\nassert names.keys() >= e.oracle_sql().keys() and not any(n.startswith('op') for n in names), names"
    subprocess.run([sys.executable, "-c", code], cwd=ROOT, check=True, timeout=120)


def test_dominance_is_counted_for_every_vector(spark, tmp_path):
    random = np.random.default_rng(3)
    points = {i: random.integers(0, 6, 3).astype(float).tolist() for i in range(60)}
    rows = [(i, [*e, 9.0]) for i, e in points.items()] + [(60, None), (61, [0.0, None, 0.0])]
    spark.createDataFrame(rows, "vec_id long, embedding array<float>").write.parquet(f"{tmp_path}/embeddings.parquet")
    beats = lambda a, b: all(x <= y for x, y in zip(a, b, strict=True)) and a != b
    want = {i: sum(beats(a, b) for b in points.values()) for i, a in points.items()} | {60: 0, 61: 0}
    found = queries.array_dominance_embeddings(spark, str(tmp_path))
    assert {r["vec_id"]: r["n_dominated"] for r in found.collect()} == want
    parts = spark.createDataFrame([(i, *e) for i, e in points.items()], "vec_id long, x double, y double, z double")
    blocks = relatives.dominance_count_by_id(parts, "vec_id", ["x", "y", "z"], block=7)
    assert {r["vec_id"]: r["n_dominated"] for r in blocks.collect()} == {i: want[i] for i in points}
