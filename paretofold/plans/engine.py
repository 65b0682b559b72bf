"""Subspace fronts over sites: a cutoff policy, a merge policy, and what they cost."""

from __future__ import annotations

from collections.abc import Sequence
from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.space import KEY, Scaling, SkylineError, Space
from ..operators.front import least_of_groups
from ..operators.grouped import scan_groups
from ..operators.merge import cross_filter, fold, merge_central, merge_relayed, rows_and_stats
from . import cutoff as cuts
from .ledger import Ledger, model, row_bytes
from .lineage import cut
from .overlay import Link, random_overlay, spanning_tree, tree_frame

#: Cutoff and merge policies by their short names: fixed or refined threshold, fixed or progressive merging.
MODES = {"FTFM": ("origin", "central"), "FTPM": ("origin", "relayed"), "RTFM": ("relayed", "central"), "RTPM": ("relayed", "relayed"), "GTTM": ("global", "tree"), "naive": ("none", "central")}


@dataclass
class Result:
    rows: DataFrame
    ledger: Ledger | None


def sites_of(cores: DataFrame) -> list[int]:
    return sorted(r[0] for r in cores.select("site_id").distinct().collect())


def subspace_front(
    cores: DataFrame,
    space: Space,
    scaling: Scaling,
    dims: Sequence[str],
    *,
    mode: str | None = None,
    cutoff: str = "origin",
    merge: str = "central",
    origin: int | None = None,
    links: Sequence[Link] | None = None,
    key: str = "query",
    ledger: bool = False,
    local_stop: bool | None = None,
    merge_strategy: str = "kway",
    index: str = "scan",
) -> Result:
    """The front of ``dims`` over all site cores.

    ``cores``: rows with ``site_id``, the space's columns and the floor key.
    ``cutoff``: origin, relayed, global or none; ``merge``: central, relayed,
    tree or cross; ``mode`` names a usual pair.  ``key`` = "space" prunes by the
    stored key alone, "query" also by the subspace.  Without a cutoff the sites
    don't stop early either, unless ``local_stop`` says so.  The answer is the
    same in every mode.
    """
    if mode:
        cutoff, merge = MODES[mode]
    if cutoff not in ("origin", "relayed", "global", "none") or merge not in ("central", "relayed", "tree", "cross"):
        raise SkylineError(f"no such policies: {cutoff}, {merge}")
    space.subspace(dims)
    spark, columns = cores.sparkSession, cores.columns
    needs_tree = cutoff == "relayed" or merge == "relayed" or ledger
    sites = sites_of(cores) if needs_tree or origin is None else []
    if origin is None:
        origin = sites[0] if sites else 0
    tree = spanning_tree(links if links is not None else random_overlay(sorted({*sites, origin}), 4), origin, sites) if needs_tree else {}
    frame = tree_frame(spark, tree) if tree else None
    stop = cutoff != "none" if local_stop is None else local_stop

    rows, column, sharpest = cores, None, float("inf")
    if cutoff == "origin":
        sharpest = cuts.origin_cutoff(cores, space, scaling, dims, origin)
    elif cutoff == "global":
        sharpest = cuts.global_cutoff(cores, space, scaling, dims)
    if sharpest < float("inf"):
        rows = cores.where(space.survives(dims, scaling, sharpest, key))
    elif cutoff == "relayed":
        column = "__cutoff"
        each = cuts.relayed_cutoffs(cores, space, scaling, dims, frame).withColumnRenamed("cutoff", column)
        rows = cores.join(F.broadcast(each), "site_id")  # one row a site, checked by the overlay
        closed = F.col(KEY) <= F.col(column)
        if key == "query":
            inner = [scaling.of(d) for d in space.subspace(dims)]
            closed = closed & ((inner[0] if len(inner) == 1 else F.least(*inner)) <= F.col(column))
        rows = rows.where(closed)

    if not ledger:  # a ledger counts what the scan reads of all rows
        rows = least_of_groups(rows, space, dims, ("site_id",))
    scanned = scan_groups(rows, space, scaling, dims, ("site_id",), cutoff=sharpest, cutoff_column=column, stats=ledger, local_stop=stop, index=index)
    if not ledger:
        return Result(_merged(scanned.select(*columns), frame, space, scaling, dims, merge, merge_strategy), None)

    scanned = cut(scanned)
    fronts, stats = rows_and_stats(scanned)
    per_site = {r["site_id"]: r["s"].asDict() for r in stats.select("site_id", F.col("__stats").alias("s")).collect()}
    sent = {s: x["rows_kept"] for s, x in per_site.items()}
    merge_ms: dict[int, float] = {}
    merge_tests = 0
    if merge == "central":
        held = cut(merge_central(fronts.select(*columns), space, scaling, dims, stats=True))
        answer, merged = rows_and_stats(held)
        done = merged.select("__stats.compute_ms", "__stats.tests").collect()  # one row
        merge_ms, merge_tests = {origin: sum(r[0] for r in done)}, sum(r[1] for r in done)
    else:  # over a network the balanced tree is the overlay's
        log: list[DataFrame] = []
        costs: list[dict] = []
        answer = merge_relayed(fronts.select(*columns), frame, space, scaling, dims, log=log, costs=costs)
        sent = {s: 0 for s in tree} | {r["site_id"]: r["n"] for x in log for r in x.collect()}
        for c in costs:
            merge_ms[c["site_id"]] = merge_ms.get(c["site_id"], 0.0) + c["ms"]
            merge_tests += c["tests"]
    answer = cut(answer.select(*columns))
    scan_ms = {s: x["compute_ms"] for s, x in per_site.items()}
    how = "central" if merge == "central" else "relayed"
    k = len(space.subspace(dims))
    total, path, hops = model(tree, scan_ms, sent, merge_ms, policy=cutoff, merge=how, k=k)
    at_origin = sum(n for s, n in sent.items() if tree[s][0] is not None and (how == "central" or tree[s][0] == origin))
    book = Ledger(
        mode=mode or f"{cutoff}+{merge}", cutoff=min([sharpest, *[x["cutoff"] for x in per_site.values()]]), rows_in=sum(x["rows_in"] for x in per_site.values()),
        rows_scanned=sum(x["rows_scanned"] for x in per_site.values()), rows_sent=sum(sent.values()), tests=sum(x["tests"] for x in per_site.values()) + merge_tests, hop_rows=hops, origin_rows=at_origin,
        answer_rows=answer.count(), work_ms=sum(scan_ms.values()) + sum(merge_ms.values()), path_ms=path, total_ms=total, hop_bytes=hops * row_bytes(k), messages=2 * (len(tree) - 1),
    )
    return Result(answer, book)


def _merged(fronts: DataFrame, tree: DataFrame | None, space: Space, scaling: Scaling, dims: Sequence[str], merge: str, strategy: str) -> DataFrame:
    if merge == "central":
        return merge_central(fronts, space, scaling, dims, strategy=strategy)
    if merge == "relayed":
        return merge_relayed(fronts, tree, space, scaling, dims)
    if merge == "cross":
        return cross_filter(fronts, space, scaling, dims)
    return fold(fronts, space, scaling, dims)
