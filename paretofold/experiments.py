"""The experiments' workloads on the given tables and on generated points.

Each returns, per setting and mode, the averages over its queries: rows, tests,
bytes, modelled times, and gains over the naive mode.  Registered settings are
sized for one machine; ``PUBLISHED`` names the published ones, which the same
functions take as parameters.
"""

from __future__ import annotations

from collections.abc import Callable, Iterable, Sequence

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .functions.space import KEY, Dim, Scaling, Space
from .offers import dealt_embeddings, embedding_points, embedding_space, wide_offers, wide_space
from .operators.core import shard_core, site_core
from .operators.grouped import HELD_ROWS, SIZE
from .plans.engine import sites_of
from .plans.lineage import cut, stored
from .plans.overlay import random_overlay
from .plans.workload_run import averages, run_workload
from .sources import datagen
from .sources.workload import queries as draw

#: Queries per setting; with several settings a smaller number by default.
COUNT, SWEEP = 100, 20
#: The published settings that a given table's points can take.
PUBLISHED = {
    "w_selectivity_uniform": {"dims": (5, 6, 7, 8, 9, 10)},
    "w_speedup_size": {"shards": (4000, 8000, 12_000)},
    "w_large": {"shards": (20_000, 40_000, 60_000, 80_000)},
    "w_degree": {"degrees": (4, 5, 6, 7)},
}
MODES = ("naive", "FTFM", "FTPM", "RTFM", "RTPM", "GTTM")
_NUMBERS = ("rows_in", "rows_scanned", "rows_sent", "tests", "hop_rows", "origin_rows", "answer_rows", "work_ms", "path_ms", "total_ms", "hop_bytes", "messages", "speedup", "total_gain")


def _cores(bound: DataFrame, space: Space) -> tuple[DataFrame, Scaling]:
    scaling = Scaling.bounds(bound, space)
    return cut(site_core(shard_core(bound, space, scaling), space, scaling)), scaling


def _measure(setting: str, bound: DataFrame, space: Space, k: int, *, degree: int = 4, count: int = COUNT, modes: Sequence[str] = MODES) -> list[tuple]:
    return _measure_each({setting: k}, bound, space, degrees={setting: degree}, count=count, modes=modes)


def _measure_each(sizes: dict[str, int], bound: DataFrame, space: Space, *, degrees: dict[str, int] | None = None, count: int = COUNT, modes: Sequence[str] = MODES) -> list[tuple]:
    """Settings (of subspace sizes, and overlay degrees) that share their points, and so their cores."""
    return _measure_cores(sizes, *_cores(bound, space), space, degrees=degrees, count=count, modes=modes)


def _measure_cores(sizes: dict[str, int], cores: DataFrame, scaling: Scaling, space: Space, *, degrees: dict[str, int] | None = None, count: int = COUNT, modes: Sequence[str] = MODES) -> list[tuple]:
    sites, out = sites_of(cores), []
    for setting, k in sizes.items():
        links = random_overlay(sites, (degrees or {}).get(setting, 4))
        books = run_workload(cores, space, scaling, draw(space.names, k, sites, count), links, modes=modes)
        out += [(setting, m, *[float(x[n]) for n in _NUMBERS]) for m, x in averages(books).items()]
    return out


def _frame(spark: SparkSession, rows: Iterable[tuple]) -> DataFrame:
    return spark.createDataFrame(list(rows), ", ".join(["setting string", "mode string", *[f"{n} double" for n in _NUMBERS]]))


def _wide(spark: SparkSession, sf: str, d: int) -> tuple[DataFrame, Space, Scaling, bool]:
    """The wide offers joined once for up to d dimensions, their bounds, and whether a task holds several rows a shard."""
    space = wide_space(d)
    rows = stored(wide_offers(spark, sf, d).select("site_id", "shard_id", *[x.column for x in space.dims]))
    shards = rows.agg(F.approx_count_distinct("shard_id")).first()[0]
    return rows, space, Scaling.bounds(rows, space), 4 * shards <= HELD_ROWS


def _wide_cores(spark: SparkSession, sf: str, dims: Sequence[int]) -> dict[int, tuple[DataFrame, Scaling, Space]]:
    """Site cores, scaling and space for each number of dimensions; those of fewer are among those of more."""
    sizes = sorted(set(dims))
    rows, space, scaling, in_place = _wide(spark, sf, sizes[-1])
    shards = stored(shard_core(rows, space, scaling, in_place=in_place).drop(KEY))
    cores = stored(site_core(shards, space, scaling, sizes=sizes))
    out = {}
    for d in sizes:
        own = wide_space(d)
        scale = scaling.within(own)
        out[d] = own.keyed(cores.where(F.col(SIZE) <= d).select("site_id", "shard_id", *[x.column for x in own.dims]), scale), scale, own
    return out


def selectivity_by_dims(spark: SparkSession, sf: str, dims: Sequence[int] = (5, 6, 7, 8, 9, 10)) -> DataFrame:
    """Rows, shard-core rows and site-core rows for growing spaces."""
    sizes = sorted(set(dims))
    rows, space, scaling, in_place = _wide(spark, sf, sizes[-1])
    shards = stored(shard_core(rows, space, scaling, sizes=sizes, in_place=in_place).drop(KEY))
    counted = lambda cores: [x or 0 for x in cores.agg(*[F.sum((F.col(SIZE) <= d).cast("long")) for d in dims]).first()]
    n = rows.count()
    out = [(d, n, a, b) for d, a, b in zip(dims, counted(shards), counted(site_core(shards, space, scaling, sizes=sizes)), strict=True)]
    return spark.createDataFrame(out, "d int, n_rows long, n_shard_core long, n_site_core long")


def _points(spark: SparkSession, kind: str, n: int, d: int, per_shard: int = datagen.ROWS_PER_SHARD, per_site: int = datagen.SHARDS_PER_SITE) -> tuple[DataFrame, Space]:
    space = Space(*[Dim(f"x{i}") for i in range(d)])
    return space.bind(getattr(datagen, kind)(spark, n, d, per_shard=per_shard, per_site=per_site)), space


def _dealt(spark: SparkSession, sf: str, d: int, shards: int = 200, per_site: int = datagen.SHARDS_PER_SITE, quarters: int = 4) -> tuple[DataFrame, Space]:
    """The given vectors' first d components, dealt evenly to shards; of each shard as many quarters as asked for."""
    space = embedding_space(d)
    return space.bind(dealt_embeddings(spark, sf, shards, per_site).where(F.pmod(F.floor(F.col("vec_id") / shards), F.lit(4)) < quarters)), space


def selectivity_uniform(spark: SparkSession, sf: str, dims: Sequence[int] = (5, 6, 7, 8, 9, 10), shards: int = 200) -> DataFrame:
    """Shares of evenly dealt vectors that shards send and that sites keep."""
    out = []
    for d in dims:
        rows, space = _dealt(spark, sf, d, shards)
        cores = cut(shard_core(rows, space, Scaling.identity()))
        n, sent, kept = rows.count(), cores.count(), site_core(cores, space, Scaling.identity()).count()
        out.append((d, n, sent, kept, *[x / y if y else None for x, y in ((sent, n), (kept, n), (kept, sent))]))
    return spark.createDataFrame(out, "d int, n_rows long, n_sent long, n_kept long, sel_shard double, sel_site double, ratio double")


def w_compute_dim(spark, sf, dims=(5, 6, 7, 8, 9, 10), count=10):
    cores = _wide_cores(spark, sf, dims)
    return _frame(spark, [r for d in dims for r in _measure_cores({f"d={d}": 3}, *cores[d], count=count)])


def w_volume_dim(spark, sf, dims=(5, 8, 10), count=10):
    cores, modes = _wide_cores(spark, sf, dims), ("naive", "FTFM", "FTPM")
    return _frame(spark, [r for d in dims for r in _measure_cores({f"d={d},k={k}": k for k in (2, 3)}, *cores[d], count=count, modes=modes)])


def w_compute_k(spark, sf, count=SWEEP):
    return _frame(spark, _measure_each({f"k={k}": k for k in (2, 3, 4)}, *_dealt(spark, sf, 8), count=count))


def _by_shards(spark, sf, shards, per_site, count):
    return [r for n in shards for r in _measure(f"shards={n}", *_dealt(spark, sf, 8, n, per_site), 3, count=count)]


def w_speedup_size(spark, sf, count=SWEEP, shards=(200, 400, 600)):
    return _frame(spark, _by_shards(spark, sf, shards, 20, count))


def w_large(spark, sf, count=SWEEP, shards=(400, 800)):
    """One site for every hundred shards."""
    return _frame(spark, _by_shards(spark, sf, shards, 100, count))


def w_degree(spark, sf, count=SWEEP, degrees=(4, 5, 6, 7)):
    named = {f"degree={g}": g for g in degrees}
    return _frame(spark, _measure_each(dict.fromkeys(named, 3), *_dealt(spark, sf, 8), degrees=named, count=count))


def w_shard_size(spark, sf, count=SWEEP, quarters=(1, 2, 4)):
    """The network stays, shards grow to all their rows."""
    return _frame(spark, [r for q in quarters for r in _measure(f"quarters={q}", *_dealt(spark, sf, 8, quarters=q), 3, count=count)])


def w_cluster(spark, sf, count=COUNT):
    return _frame(spark, [r for sites in ("anchor", "label") for r in _measure(sites, embedding_points(spark, sf, 3, sites), embedding_space(3), 3, count=count)])


def w_cluster_dim(spark, sf, count=SWEEP):
    return _frame(spark, [r for d in (3, 5, 8) for r in _measure(f"d={d}", embedding_points(spark, sf, d), embedding_space(d), 3, count=count)])


def w_generated(spark, sf, count=COUNT):
    """Vectors dealt evenly to sites, and one cluster a site with queries on all its dimensions."""
    even = _measure("even,d=8", *_dealt(spark, sf, 8), 3, count=count)
    return _frame(spark, [*even, *_measure("clustered,d=3", embedding_points(spark, sf, 3), embedding_space(3), 3, count=count)])


def w_cardinality(spark, sf, count=SWEEP, quarters=(1, 4)):
    """A quarter of the vectors, and all."""
    return _frame(spark, [r for q in quarters for r in _measure(f"quarters={q}", *_dealt(spark, sf, 5, quarters=q), 3, count=count)])


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    found = (w_compute_dim, w_volume_dim, w_compute_k, w_speedup_size, w_large, w_degree, w_shard_size, w_cluster, w_cluster_dim, w_generated, w_cardinality)
    return {"w_selectivity": selectivity_by_dims, "w_selectivity_uniform": selectivity_uniform} | {f.__name__: f for f in found}
