import numpy as np
import pytest

from paretofold.functions.space import Dim, Scaling, SkylineError, Space, subspaces
from paretofold.operators.core import admit_shard, core, evict_shard, shard_core, site_core
from paretofold.operators.front import front, front_per_group
from paretofold.operators.grouped import scan_groups
from paretofold.operators.merge import block_merge, settle
from paretofold.plans import baselines, cutoff, laws, planner
from paretofold.plans.engine import MODES, subspace_front
from paretofold.plans.overlay import chain, random_overlay, spanning_tree, star, tree_frame
from paretofold.plans.workload_run import averages, run_workload
from paretofold.sources import datagen, point_source
from paretofold.sources.corestore import CoreStore
from paretofold.sources.workload import queries

NAMES = [f"x{i}" for i in range(4)]
SPACE = Space(*NAMES)


@pytest.fixture(scope="module")
def grid(spark):
    rows = SPACE.bind(datagen.grid(spark, 1200, 4, side=7, per_shard=60, per_site=4)).persist()
    table = rows.toPandas()
    return rows, table.id.to_numpy(), table[[d.column for d in SPACE.dims]].to_numpy()


@pytest.fixture(scope="module")
def cores(grid):
    rows = grid[0]
    scaling = Scaling.bounds(rows, SPACE)
    return site_core(shard_core(rows, SPACE, scaling), SPACE, scaling).persist(), scaling


def ids(df):
    return sorted(r[0] for r in df.select("id").collect())


def truth(grid, dims, strict=False):
    _, key, v = grid
    return sorted(key[brute(v[:, [NAMES.index(d) for d in dims]], strict)].tolist())


brute = baselines.brute_force

F1 = [("r1", 1, 6), ("r2", 3, 3), ("r3", 6, 1), ("r4", 6, 5), ("r5", 3, 4), ("r6", 4, 7), ("r7", 8, 8)]


def names(df):
    return {r["name"] for r in df.collect()}


def test_small_figure(spark):
    space = Space("x", "y")
    rows = space.bind(spark.createDataFrame([(n, float(a), float(b)) for n, a, b in F1], "name string, x double, y double"))
    assert names(front(rows, space, ["x", "y"])) == {"r1", "r2", "r3"}
    assert names(front(rows, space, ["x"])) == {"r1"}
    assert names(front(rows, space, ["y"])) == {"r3"}
    assert names(core(rows, space, Scaling.identity())) == {"r1", "r2", "r3", "r5"}
    assert names(baselines.value_match_superset(rows, space)) == {"r1", "r2", "r3", "r4", "r5"}
    assert names(baselines.union_of_fronts(rows, space)) == {"r1", "r2", "r3"}


def test_three_shards_of_a_site(spark):
    shards = {
        "A": {"a1": (2, 5, 4, 3), "a2": (4, 2, 6, 5), "a3": (2, 6, 5, 3), "a4": (6, 4, 1, 6), "a5": (5, 7, 3, 1)},
        "B": {"b1": (1, 6, 7, 4), "b2": (7, 1, 5, 7), "b3": (8, 7, 8, 8), "b4": (3, 3, 3, 8)},
        "C": {"c1": (6, 5, 6, 7), "c2": (7, 8, 7, 9), "c3": (9, 6, 8, 8), "c4": (3, 4, 2, 2), "c5": (3, 5, 4, 6)},
    }
    space = Space("d1", "d2", "d3", "d4")
    rows = space.bind(spark.createDataFrame([(s, n, 0, *map(float, v)) for s, x in shards.items() for n, v in x.items()], "shard_id string, name string, site_id int, d1 double, d2 double, d3 double, d4 double"))
    local = shard_core(rows, space, Scaling.identity())
    assert names(local) == {"a1", "a2", "a3", "a4", "a5", "b1", "b2", "b4", "c4", "c5"}
    site = site_core(local, space, Scaling.identity(), salts=3)
    assert names(site) == {"a1", "a2", "a3", "a4", "a5", "b1", "b2", "b4", "c4", "c5"}
    for dims, want in ((["d1"], {"b1"}), (["d2", "d3"], {"a4", "b2", "b4"}), (["d1", "d2", "d4"], {"a1", "a2", "a5", "b1", "b2", "b4", "c4"})):
        assert names(subspace_front(site, space, Scaling.identity(), dims).rows) == want


def test_a_cutoff_on_the_stored_key_alone_ships_more(spark):
    """A row kept for a dimension outside the query may be beaten only by a row that the cutoff removed."""
    space = Space("x", "y")
    rows = space.bind(spark.createDataFrame([("s", 0, 2.0, 5.0), ("q", 1, 3.0, 9.0), ("p1", 1, 4.0, 1.0), ("p2", 1, 4.0, 1.5)], "name string, site_id int, x double, y double"))
    cores = space.keyed(rows, Scaling.identity())
    sent = {}
    for key in ("space", "query"):
        got = subspace_front(cores, space, Scaling.identity(), ["x"], mode="FTFM", origin=0, key=key, ledger=True)
        assert names(got.rows) == {"s"}
        sent[key] = got.ledger.origin_rows
    assert sent == {"space": 2, "query": 0}


@pytest.mark.parametrize("dims", [["x1"], ["x2", "x0"], ["x0", "x1", "x3", "x1"]])
def test_front_forms_agree(grid, dims):
    for algorithm in ("auto", "least", "fold", "pilot", "cross", "anti_join"):
        assert ids(front(grid[0], SPACE, dims, algorithm=algorithm)) == truth(grid, list(dict.fromkeys(dims)))
    for algorithm in ("auto", "fold", "pilot", "cross", "anti_join"):
        assert ids(front(grid[0], SPACE, dims, algorithm=algorithm, relation="core")) == truth(grid, list(dict.fromkeys(dims)), strict=True)


def test_merges_in_blocks_agree(grid, cores, monkeypatch):
    rows, scaling = grid[0], cores[1]
    shards = shard_core(rows, SPACE, scaling).persist()
    whole = ids(cores[0])
    parts = scan_groups(shards, SPACE, scaling, NAMES, ("site_id", "shard_id"), relation="core")
    assert ids(block_merge(parts, SPACE, NAMES, by=("site_id",), relation="core", block_rows=40)) == whole
    assert ids(site_core(shards, SPACE, scaling, salts=3)) == whole
    assert ids(settle(shards, SPACE, NAMES, relation="core", most=5)) == truth(grid, NAMES, strict=True)
    for algorithm in ("least", "scan"):
        assert ids(core(rows, SPACE, scaling, algorithm)) == truth(grid, NAMES, strict=True)


def test_raw_rows_are_reduced_before_they_move(grid):
    shards = shard_core(grid[0], SPACE, Scaling.identity())
    plan = shards._jdf.queryExecution().sparkPlan().toString()
    assert plan.index("FlatMapGroups") < plan.index("MapInArrow") and "Exchange" not in plan[plan.index("MapInArrow") :]
    assert shards._jdf.queryExecution().executedPlan().toString().count("Exchange") == 1


@pytest.mark.parametrize("mode", MODES)
def test_modes_agree(grid, cores, mode):
    sites, scaling = cores
    dims = ["x0", "x2", "x3"]
    got = subspace_front(sites, SPACE, scaling, dims, mode=mode, ledger=True)
    assert ids(got.rows) == truth(grid, dims)
    assert got.ledger.answer_rows == len(truth(grid, dims))


@pytest.mark.parametrize("links", [chain([0, 1, 2, 3, 4]), star([0, 1, 2, 3, 4], 2), [(0, 1), (1, 2), (2, 3), (3, 4), (4, 0)]])
def test_overlays_agree(grid, cores, links):
    got = subspace_front(cores[0], SPACE, cores[1], ["x1", "x3"], mode="RTPM", origin=3, links=links)
    assert ids(got.rows) == truth(grid, ["x1", "x3"])


def test_kway_cross_and_rtree_agree(grid, cores):
    dims = ["x0", "x1", "x2"]
    for options in ({"merge_strategy": "kway"}, {"merge": "cross"}, {"index": "rtree"}, {"cutoff": "global", "key": "space"}):
        assert ids(subspace_front(*cores[:1], SPACE, cores[1], dims, **options).rows) == truth(grid, dims)


def test_cutoffs_are_ordered_and_equal_the_messages(spark, cores):
    sites, scaling = cores
    tree = spanning_tree(random_overlay(range(5), 3), 2, range(5))
    dims = ["x0", "x1"]
    relayed = {r[0]: r[1] for r in cutoff.relayed_cutoffs(sites, SPACE, scaling, dims, tree_frame(spark, tree)).collect()}
    least = {r[0]: r[1] for r in sites.groupBy("site_id").agg({"site_id": "max"}).collect()}
    least = {s: cutoff.origin_cutoff(sites, SPACE, scaling, dims, s) for s in least}
    assert relayed == cutoff.simulate_messages(least, tree)
    low, origin = cutoff.global_cutoff(sites, SPACE, scaling, dims), least[2]
    assert all(low <= t <= origin for t in relayed.values())
    assert all(relayed[s] <= relayed[p] for s, (p, _) in tree.items() if p is not None)


def test_laws_hold(grid):
    rows, scaling = grid[0], Scaling.bounds(grid[0], SPACE)
    dims = ["x0", "x1"]
    assert laws.front_in_core(rows, SPACE, scaling, dims).isEmpty()
    assert laws.cutoff_safe(rows, SPACE, scaling, dims).isEmpty()
    assert laws.local_necessity(rows, SPACE, dims, "site_id").isEmpty()
    assert laws.merge_monoid(rows, SPACE, dims).isEmpty()
    assert laws.subspace_witness(rows, SPACE, ["x0"], dims).isEmpty()


def test_every_subspace_is_in_the_core(grid):
    kept = set(truth(grid, NAMES, strict=True))
    assert all(set(truth(grid, u)) <= kept for u in subspaces(NAMES))


def test_shards_come_and_go(grid):
    rows, scaling = grid[0], Scaling.bounds(grid[0], SPACE)
    shards = shard_core(rows, SPACE, scaling).persist()
    whole = ids(site_core(shards, SPACE, scaling))
    without = site_core(shard_core(rows.where("shard_id <> 3"), SPACE, scaling), SPACE, scaling).persist()
    assert ids(admit_shard(without, rows.where("shard_id = 3"), SPACE, scaling)) == whole
    assert ids(evict_shard(shards, site_core(shards, SPACE, scaling), 3, SPACE, scaling)) == ids(without)


@pytest.mark.parametrize("scaling", ["identity", "bounds", "quantile", "declared"])
def test_scaling_changes_nothing(grid, scaling):
    rows = grid[0]
    made = {"identity": Scaling.identity, "bounds": lambda: Scaling.bounds(rows, SPACE), "quantile": lambda: Scaling.quantile(rows, SPACE, 8), "declared": lambda: Scaling.declared(dict.fromkeys(NAMES, 1), dict.fromkeys(NAMES, 3))}[scaling]()
    assert ids(front(rows, SPACE, ["x0", "x1", "x2"], scaling=made)) == truth(grid, ["x0", "x1", "x2"])
    assert ids(core(rows, SPACE, made)) == truth(grid, NAMES, strict=True)


def test_store_round_trip_pushes_the_cutoff_down(spark, grid, tmp_path):
    store = CoreStore.build(grid[0], SPACE, str(tmp_path / "cores"))
    dims = ["x1", "x2", "x3"]
    assert ids(planner.answer_from(store, dims)) == truth(grid, dims)
    plan = store.read(cutoff=0.25, sites=[1])._jdf.queryExecution().toString()
    assert "LessThanOrEqual(floor_key" in plan and "PartitionFilters: [isnotnull(site_id" in plan
    high = grid[0].where("d_x1 <= 3")
    assert ids(planner.answer_from(store, dims, {"x1": 3})) == ids(front(high, SPACE, dims))


def test_default_plan_has_no_nested_loop(grid):
    plan = front(grid[0], SPACE, ["x0", "x1", "x2"])._jdf.queryExecution().toString()
    assert "NestedLoop" not in plan and "Cartesian" not in plan


def test_workload_agrees_and_relaying_never_ships_more(grid, cores):
    sites, scaling = cores
    drawn = queries(NAMES, 3, range(5), count=6)
    books = run_workload(sites, SPACE, scaling, drawn, random_overlay(range(5), 3), modes=list(MODES))
    per = len(MODES)
    for i, q in enumerate(drawn):
        assert {b.answer_rows for b in books[i * per : (i + 1) * per]} == {len(truth(grid, q.dims))}
    mean = averages(books)
    assert mean["FTPM"]["hop_rows"] <= mean["FTFM"]["hop_rows"] <= mean["naive"]["hop_rows"]
    assert mean["GTTM"]["rows_scanned"] <= mean["RTFM"]["rows_scanned"] <= mean["FTFM"]["rows_scanned"] <= mean["naive"]["rows_scanned"]


def test_selectivity_of_uniform_points(spark):
    """Seven dimensions, 20 shards of 250 rows a site: about 59 % and 22 % of the rows."""
    space = Space(*[Dim(f"x{i}") for i in range(7)])
    rows = space.bind(datagen.uniform(spark, 10_000, 7))
    shards = shard_core(rows, space, Scaling.identity()).persist()
    assert abs(shards.count() / 10_000 - 0.59) < 0.03
    assert abs(site_core(shards, space, Scaling.identity()).count() / 10_000 - 0.22) < 0.03


def test_groups_and_incomplete_rows(spark):
    rows = spark.createDataFrame([(1, "a", 1.0, 2.0), (2, "a", None, 1.0), (3, "b", float("nan"), 0.0), (4, "b", 5.0, 5.0), (5, "b", 5.0, 5.0)], "id int, g string, x double, y double")
    space = Space("x", "y")
    with pytest.raises(Exception, match="without a value"):
        space.bind(rows).collect()
    assert ids(front_per_group(space.bind(rows, "drop"), space, ["x", "y"], ["g"])) == [1, 4, 5]
    assert ids(front(space.bind(rows, "worst"), space, ["x", "y"], scaling=Scaling.identity())) == [1, 3]
    assert front(space.bind(rows.limit(0)), space, ["x", "y"]).isEmpty()


def test_errors(spark):
    with pytest.raises(SkylineError):
        Space()
    with pytest.raises(SkylineError):
        Space("a", "a")
    with pytest.raises(SkylineError):
        Space("a").subspace([])
    with pytest.raises(SkylineError):
        Space("name").bind(spark.createDataFrame([("x",)], "name string"))
    with pytest.raises(SkylineError):
        spanning_tree([(1, 2)], 1, [1, 2, 3])


def test_generated_source(spark):
    point_source.register(spark)
    rows = spark.read.format("pareto_points").option("rows", 1000).option("dims", 3).option("kind", "clustered").load()
    assert rows.count() == 1000 and rows.columns == ["id", "shard_id", "site_id", "x0", "x1", "x2"]
    assert np.isfinite(rows.toPandas()[["x0", "x1", "x2"]].to_numpy()).all()


def test_published_directions_on_uniform_points(spark):
    """Fixed thresholds compute least and refined ones less than none; merging on the way carries least and is soonest done."""
    from paretofold.experiments import _measure, _points

    rows, space = _points(spark, "uniform", 15_000, 6, per_site=6)
    out = {r[1]: dict(zip(("rows_in", "rows_scanned", "rows_sent", "tests", "hop_rows", "origin_rows", "answer_rows", "work_ms", "path_ms", "total_ms"), r[2:], strict=False)) for r in _measure("u", rows, space, 3, count=8)}
    assert len({m["answer_rows"] for m in out.values()}) == 1
    assert out["FTFM"]["tests"] < out["naive"]["tests"] and out["RTFM"]["rows_scanned"] <= out["FTFM"]["rows_scanned"] < out["naive"]["rows_scanned"]
    assert out["FTPM"]["hop_rows"] < out["FTFM"]["hop_rows"] <= out["naive"]["hop_rows"]
    assert all(out[m]["total_ms"] < out["naive"]["total_ms"] for m in ("FTPM", "RTPM", "GTTM"))
    assert out["GTTM"]["hop_rows"] <= out["RTPM"]["hop_rows"] <= out["FTPM"]["hop_rows"]
