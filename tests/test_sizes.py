"""Kernels and queries on more rows, and more copies, than the given tables have."""

import time

import numpy as np
import pytest
from pyspark.sql import functions as F

from paretofold.functions.relation import beaten, block_dominates, block_strictly_dominates, core_of
from paretofold.functions.space import Scaling, Space
from paretofold.operators.core import core_of_sites, evict_shard, shard_core, site_core
from paretofold.operators.grouped import core_groups
from paretofold.plans.baselines import brute_force, ship_all


@pytest.mark.parametrize("side", [3, 40, 1 << 30])
@pytest.mark.parametrize("dims", [1, 2, 5])
def test_bits_decide_as_the_definition(dims, side):
    draw = np.random.default_rng(dims)
    for rows, rivals in ((700, 5000), (1500, 300), (1, 900), (0, 10), (10, 0)):
        v, by = (draw.integers(0, side, (n, dims)).astype(float) for n in (rows, rivals))
        for strict, test in ((False, block_dominates), (True, block_strictly_dominates)):
            assert (beaten(v, by, strict) == test(by, v).any(axis=0)).all()
        assert np.flatnonzero(core_of(v)).tolist() == (brute_force(v, strict=True).tolist() if rows else [])


def test_a_site_of_many_copies_is_merged_in_seconds(spark):
    space = Space(*[f"x{i}" for i in range(8)])
    one = np.random.default_rng(1).random((8000, 8))
    rows = spark.createDataFrame([(0, 0, *map(float, r)) for r in one], "site_id int, shard_id int, " + ", ".join(f"x{i} double" for i in range(8)))
    rows = space.bind(rows.withColumn("copy", F.explode(F.sequence(F.lit(1), F.lit(20)))))
    keyed = space.keyed(rows, Scaling.identity()).localCheckpoint()
    began = time.perf_counter()
    found = site_core(keyed, space, Scaling.identity(), salts=1).groupBy("copy").count().collect()
    assert {r["count"] for r in found} == {len(brute_force(one, strict=True))} and len(found) == 20
    assert time.perf_counter() - began < 40  # by cells of whole windows it took minutes


def test_groups_longer_than_a_task_holds_and_null_groups(spark, monkeypatch):
    monkeypatch.setattr("paretofold.operators.grouped.HELD_ROWS", 64)
    space = Space("x0", "x1", "x2")
    rows = spark.range(3000).select(F.when(F.col("id") % 7 != 3, F.col("id") % 7).alias("g"), *[F.pmod(F.xxhash64("id", F.lit(i)), F.lit(40)).cast("double").alias(f"x{i}") for i in range(3)])
    rows = space.bind(rows).cache()
    got = sorted(map(tuple, core_groups(rows, space, ("g",)).select("g", *[f"x{i}" for i in range(3)]).collect()), key=str)
    want = []
    for g in {r[0] for r in rows.select("g").collect()}:
        own = [tuple(r) for r in rows.where(F.col("g").eqNullSafe(F.lit(g))).select("g", "x0", "x1", "x2").collect()]
        want += [own[i] for i in brute_force(np.array([r[1:] for r in own]), strict=True)]
    assert got == sorted(want, key=str)


def test_blocks_and_salts_keep_every_copy(spark):
    space = Space("x0", "x1", "x2")
    rows = spark.range(4000).select("id", (F.col("id") % 3).cast("int").alias("site_id"), (F.col("id") % 60).cast("int").alias("shard_id"), *[F.pmod(F.xxhash64(F.col("id") % 400, F.lit(i)), F.lit(30)).cast("double").alias(f"x{i}") for i in range(3)])
    shards = shard_core(space.bind(rows), space, Scaling.identity())
    ids = lambda df: sorted(r[0] for r in df.select("id").collect())
    assert ids(site_core(shards, space, Scaling.identity(), salts=1)) == ids(site_core(shards, space, Scaling.identity(), salts=4))


def test_all_rows_are_shipped_however_many(spark):
    space = Space("x0", "x1")
    rows = space.bind(spark.range(120_000).select("id", (F.col("id") % 401).cast("double").alias("x0"), (F.col("id") % 397).cast("double").alias("x1")))
    assert [r["id"] for r in ship_all(rows, space, Scaling.bounds(rows, space), space.names).collect()] == [0]


def test_workloads_read_a_given_table(spark, tmp_path):
    import duckdb
    from pyspark.errors import AnalysisException

    from paretofold import experiments
    from paretofold.oracles import ORACLES

    found = experiments.queries()
    for name in ("w_cardinality", "w_compute_k", "w_degree", "w_generated", "w_large", "w_selectivity_uniform", "w_shard_size", "w_speedup_size"):
        with pytest.raises(AnalysisException):  # made-up points needed no table
            found[name](spark, str(tmp_path))
    draw = np.random.default_rng(2).random((450, 12)).round(1)
    spark.createDataFrame([(i, r.tolist()) for i, r in enumerate(draw)], "vec_id long, embedding array<float>").coalesce(1).write.parquet(str(tmp_path / "embeddings.parquet"))
    with duckdb.connect() as db:
        db.execute(f"CREATE VIEW embeddings AS SELECT * FROM '{tmp_path}/embeddings.parquet/*.parquet'")
        want = db.execute(ORACLES["w_selectivity_uniform"]).fetchall()
    assert sorted(map(tuple, found["w_selectivity_uniform"](spark, str(tmp_path)).collect())) == sorted(want)
    sized = experiments.w_shard_size(spark, str(tmp_path), count=2)
    assert {r["setting"] for r in sized.collect()} == {"quarters=1", "quarters=2", "quarters=4"}


def _dealt_rows(spark, n=4000):
    """Few values but in one dimension, rows of seven sites (one null), every row twice."""
    value = lambda i, m: F.pmod(F.xxhash64(F.col("id") % (n // 2), F.lit(i)), F.lit(m)).cast("double")
    site = F.when(F.col("id") % 7 != 3, F.col("id") % 7).cast("int")
    rows = spark.range(n).select("id", site.alias("site_id"), (F.col("id") % 70).cast("int").alias("shard_id"), value(0, 9).alias("x0"), value(1, 1 << 20).alias("x1"), value(2, 7).alias("x2"))
    return rows.localCheckpoint(), Space("x0", "x1", "x2")


def _by_definition(rows, strict, dims=("x0", "x1", "x2")):
    sites: dict = {}
    for r in rows.collect():
        sites.setdefault(r["site_id"], []).append((r["id"], *[r[x] for x in dims]))
    return sorted(own[i][0] for own in sites.values() for i in brute_force(np.array([r[1:] for r in own]), strict=strict))


@pytest.mark.parametrize("most", [10, 200_000])
def test_site_cores_of_few_valued_rows_move_none_of_them(spark, monkeypatch, most):
    monkeypatch.setattr("paretofold.operators.front.BROADCAST_ROWS", most)
    rows, space = _dealt_rows(spark)
    found = core_of_sites(space.bind(rows), space, Scaling.identity())
    plan = found._jdf.queryExecution().executedPlan().toString()
    assert most == 10 or not any(x in plan for x in ("hashpartitioning", "InArrow"))  # shards first took both
    want = _by_definition(rows, strict=True)
    assert sorted(r["id"] for r in found.collect()) == want and len(want) < 4000
    many = Space("x0", "x1", "id")  # too many values: shards, then sites
    got = core_of_sites(many.bind(rows), many, Scaling.identity())
    assert sorted(r["id"] for r in got.collect()) == _by_definition(rows, strict=True, dims=("x0", "x1", "id"))


def test_no_rows_have_no_site_cores(spark):
    rows, space = _dealt_rows(spark)
    assert core_of_sites(space.bind(rows.limit(0)), space, Scaling.identity()).collect() == []


def test_a_leaving_shard_is_taken_from_rows(spark):
    rows, space = _dealt_rows(spark)
    bound = space.bind(rows)
    left = evict_shard(bound, core_of_sites(bound, space, Scaling.identity()), 5, space, Scaling.identity())
    assert sorted(r["id"] for r in left.collect()) == _by_definition(rows.where("shard_id != 5"), strict=True)


def test_streamed_batches_leave_the_cores_of_all_rows(spark, tmp_path):
    from paretofold.streaming import StreamingCores

    rows, space = _dealt_rows(spark)
    rows = rows.where("site_id is not null")  # a stored site has a folder
    cores = StreamingCores(space, Scaling.identity(), str(tmp_path / "cores"))
    for k in range(2):
        cores.admit(rows.where(F.col("id") % 2 == k), k)
    assert sorted(r["id"] for r in cores.store(spark).read().collect()) == _by_definition(rows, strict=True)


@pytest.mark.parametrize("mode", ["FTFM", "FTPM", "RTPM", "naive"])
def test_modes_scan_only_what_can_be_in_a_front(spark, monkeypatch, mode):
    from paretofold.plans import engine

    rows, space = _dealt_rows(spark)
    rows = rows.where("site_id is not null")
    scaling = Scaling.bounds(space.bind(rows), space)
    cores = core_of_sites(space.bind(rows), space, scaling).localCheckpoint()
    seen, scan = [], engine.scan_groups
    monkeypatch.setattr(engine, "scan_groups", lambda df, *a, **k: seen.append(df.count()) or scan(df, *a, **k))
    dims = ("x1", "x2")
    got = engine.subspace_front(cores, space, scaling, dims, mode=mode, origin=0).rows
    everything = np.array([[r["x1"], r["x2"]] for r in rows.collect()])
    ids = [r["id"] for r in rows.collect()]
    assert sorted(r["id"] for r in got.collect()) == sorted(ids[i] for i in brute_force(everything))
    assert seen[0] <= 2 * 7 * 6 < cores.count()  # a site and value of x2 sends its least x1, in two copies


def test_rows_sent_are_counted_from_what_can_be_in_a_front(spark, monkeypatch):
    from paretofold import queries

    seen, scan = [], queries.scan_groups
    monkeypatch.setattr(queries, "scan_groups", lambda df, *a, **k: seen.append(df.count()) or scan(df, *a, **k))
    sent = {(r["policy"], r["site_id"]): r["n_sent"] for r in queries.mode_rows_sent(spark, "/root/testdata/sf0.001").collect()}
    held = queries.line_store(spark, "/root/testdata/sf0.001").read()
    for r in held.select("site_id").distinct().collect():
        own = np.array([list(x) for x in held.where(F.col("site_id") == r["site_id"]).select("d_price", "d_disc", "d_tax").collect()])
        assert sent["none", r["site_id"]] == len(brute_force(own))
    assert seen[0] < queries._policy_rows(spark, "/root/testdata/sf0.001")[0].count()  # which were scanned


def test_a_ledger_reads_the_store(spark, monkeypatch):
    from paretofold import queries

    held = queries.line_store(spark, "/root/testdata/sf0.001")
    monkeypatch.setattr(queries, "line_offers", lambda *a: pytest.fail("the offers are read anew"))
    books = {r["mode"]: r for r in queries.mode_ledger(spark, "/root/testdata/sf0.001").collect()}
    assert books["naive"]["rows_in"] == books["naive"]["rows_scanned"] == held.read().count() and len({r["answer_rows"] for r in books.values()}) == 1


def test_cores_of_growing_spaces_by_cells_as_by_definition(monkeypatch):
    from paretofold.functions import relation

    draw = np.random.default_rng(5)
    monkeypatch.setattr(relation, "MANY", 64)
    monkeypatch.setattr(relation, "CELL", 8)
    monkeypatch.setattr(relation, "PILOTS", 4)
    for pairs in (16, 1024):
        monkeypatch.setattr(relation, "PAIRS", pairs)
        for n, sides in ((900, (3, 1 << 20, 5, 40)), (900, (1 << 20, 1 << 20, 1 << 20, 1 << 20)), (300, (2, 2, 2, 1)), (1, (5, 5, 5, 5)), (0, (5, 5, 5, 5))):
            v = np.column_stack([draw.integers(0, side, n) for side in sides]).astype(float)
            v = v[draw.integers(0, n, n)] if n else v
            lost = relation.core_sizes(v, (1, 3, 4))
            for i, size in enumerate((1, 3, 4)):
                assert np.flatnonzero(lost <= i).tolist() == (brute_force(v[:, :size], strict=True).tolist() if n else [])


def test_selectivity_of_growing_spaces_deals_rows_once(spark, monkeypatch):
    from paretofold import experiments
    from paretofold.operators import core

    dealt, deal = [], core.core_groups
    monkeypatch.setattr(core, "core_groups", lambda *a: dealt.append(a) or deal(*a))
    got = experiments.selectivity_by_dims(spark, "/root/testdata/sf0.001", (7, 5, 6)).collect()
    assert len(dealt) == 2  # shards and sites, which each number of dimensions took anew
    rows, space, scaling, _ = experiments._wide(spark, "/root/testdata/sf0.001", 7)
    held = rows.cache()
    for d, r in zip((7, 5, 6), got, strict=True):
        own = Space(*space.dims[:d])
        shards = shard_core(held, own, scaling.within(own))
        assert tuple(r) == (d, held.count(), shards.count(), site_core(shards, own, scaling.within(own)).count())


def test_cores_of_growing_spaces_in_salted_parts(spark):
    from paretofold.operators.grouped import SIZE

    rows, space = _dealt_rows(spark)
    rows = rows.where("site_id is not null")
    bound = space.bind(rows).localCheckpoint()
    for salts in (1, 4):
        found = site_core(bound, space, Scaling.identity(), salts, (1, 2, 3))
        for n in (1, 2, 3):
            assert sorted(r["id"] for r in found.where(F.col(SIZE) <= n).collect()) == _by_definition(rows, strict=True, dims=("x0", "x1", "x2")[:n])


def test_a_scan_of_all_rows_counts_as_one_that_goes_block_by_block():
    from paretofold.operators.kernel import Scan, scan_whole

    draw = np.random.default_rng(7)
    for turn in range(60):
        n, side, cutoff = int(draw.integers(0, 1200)), (2, 6, 1 << 20)[turn % 3], (np.inf, 0.4)[turn % 2]
        full = draw.integers(0, side, (n, 4)).astype(float)
        full = full[draw.integers(0, n, n)] if n else full
        keys, reach = (full / side).min(axis=1), (full[:, :3] / side).max(axis=1, initial=0.0)
        if turn % 4 == 0:
            reach[:] = np.inf
        scan = Scan(3, cutoff=cutoff)
        kept, _ = scan.take(full[:, :3], keys, reach)
        found, counted = scan_whole(list(full[:, :3].T), keys, reach, cutoff)
        want = scan.stats()
        assert found.tolist() == kept.tolist() and counted == {k: want[k] for k in counted} and len(counted) == len(want) - 1


def test_workloads_of_growing_spaces_share_their_cores(spark, monkeypatch):
    from paretofold import experiments
    from paretofold.operators import core
    from paretofold.plans import workload_run

    dealt, deal = [], core.core_groups
    monkeypatch.setattr(core, "core_groups", lambda *a: dealt.append(a) or deal(*a))
    few = experiments.w_compute_dim(spark, "/root/testdata/sf0.001", dims=(6, 5), count=1).collect()
    assert len(dealt) == 2 and [r["setting"] for r in few[::6]] == ["d=6", "d=5"]
    monkeypatch.setattr(workload_run, "DEALT", 0)
    many = experiments.w_compute_dim(spark, "/root/testdata/sf0.001", dims=(6, 5), count=1).collect()
    names = ("setting", "mode", "rows_in", "rows_scanned", "rows_sent", "hop_rows", "answer_rows")
    assert [[r[n] for n in names] for r in few] == [[r[n] for n in names] for r in many]


def test_volumes_of_growing_spaces_share_their_cores(spark, monkeypatch):
    from paretofold import experiments
    from paretofold.operators import core

    dealt, deal = [], core.core_groups
    monkeypatch.setattr(core, "core_groups", lambda *a: dealt.append(a) or deal(*a))
    got = experiments.w_volume_dim(spark, "/root/testdata/sf0.001", dims=(5, 6), count=1).collect()
    assert len(dealt) == 2 and [r["setting"] for r in got[::3]] == ["d=5,k=2", "d=5,k=3", "d=6,k=2", "d=6,k=3"]
    assert len({(r["setting"], r["answer_rows"]) for r in got}) == 4
