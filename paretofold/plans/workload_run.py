"""A whole workload at once: many queries, all policies, a few Spark jobs.

Each site's core is scanned in one task for every query and cutoff policy; the
merges of all queries go through the same jobs, keyed by query.  Everything the
driver holds is a number per query, policy and site.
"""

from __future__ import annotations

import time
from collections import defaultdict
from collections.abc import Iterator, Sequence
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.space import KEY, Scaling, Space
from ..operators.kernel import scan_whole
from ..sources.workload import Query
from .cutoff import INF, simulate_messages
from .engine import MODES
from .ledger import Ledger, model, row_bytes
from .lineage import cut
from .overlay import Link, spanning_tree

#: Rows beyond which groups are dealt to a given number of tasks.
DEALT = 1 << 18
_SCANNED = pa.schema([("query_id", pa.int32()), ("policy", pa.string()), ("site_id", pa.int32()), ("at", pa.int32()), ("v", pa.list_(pa.float64())), ("key", pa.float64()), ("reach", pa.float64()), ("n", pa.list_(pa.float64()))])
_SCHEMA = "query_id int, policy string, site_id int, at int, v array<double>, key double, reach double, n array<double>"


def _rows(query_id: int, policy: str, site: int, v: Sequence[np.ndarray], key: np.ndarray, reach: np.ndarray, scan: dict, ms: float) -> pa.RecordBatch:
    """Surviving rows and, last, a row of counters."""
    n, k = len(key), len(v)
    counters = [float(scan["rows_in"]), float(scan["rows_scanned"]), float(n), float(scan["tests"]), scan["cutoff"], ms]
    same = [pa.repeat(pa.scalar(x, _SCANNED.field(i).type), n) for i, x in enumerate((query_id, policy, site, site))]
    lists = pa.ListArray.from_arrays(pa.array(np.arange(n + 1, dtype=np.int32) * k), pa.array(np.column_stack(v).ravel()))
    rows = [*same, lists, pa.array(key), pa.array(reach), pa.nulls(n, _SCANNED.field("n").type)]
    last = [[query_id], [policy], [site], [site], [None], [None], [None], [counters]]
    return pa.record_batch([pa.concat_arrays([r.cast(f.type), pa.array(x, f.type)]) for r, x, f in zip(rows, last, _SCANNED, strict=True)], schema=_SCANNED)


def _scan(v: Sequence[np.ndarray], key: np.ndarray, reach: np.ndarray, cutoff: float, stop: bool = True) -> tuple[np.ndarray, dict, float]:
    began = time.perf_counter_ns()
    kept, scan = scan_whole(v, key, reach if stop else np.full(len(key), INF), cutoff)
    return kept, scan, (time.perf_counter_ns() - began) / 1e6


def run_workload(cores: DataFrame, space: Space, scaling: Scaling, queries: Sequence[Query], links: Sequence[Link], *, modes: Sequence[str] = ("naive", "FTFM", "FTPM", "RTFM", "RTPM"), key: str = "query", bandwidth: int = 4096, hop_ms: float = 0.0) -> list[Ledger]:
    """A ledger per query and mode, in that order.

    A site's core has to fit its task; sites are what the experiments vary.
    """
    names = [d.column for d in space.dims]
    place = {d.name: i for i, d in enumerate(space.dims)}
    dims = {q.query_id: [place[n] for n in dict.fromkeys(q.dims)] for q in queries}
    held = cores.select(F.col("site_id").cast("int").alias("site_id"), *names, KEY)

    def load(batches: Iterator[pa.RecordBatch]) -> tuple[list[np.ndarray], list[np.ndarray], np.ndarray]:
        table = pa.Table.from_batches(list(batches))
        k = table.column(KEY).to_numpy()
        order = np.argsort(k, kind="stable")  # as the store keeps it
        v = [table.column(n).to_numpy()[order] for n in names]
        return v, [scaling.values(d, x) for d, x in zip(space.dims, v, strict=True)], k[order]

    least: dict[int, dict[int, float]] = defaultdict(dict)
    n_rows = 0
    for r in held.groupBy("site_id").agg(F.count("*").alias("n"), *[F.min(space.reach(q.dims, scaling)).alias(f"q{q.query_id}") for q in queries]).collect():
        n_rows += r["n"]
        for q in queries:
            least[q.query_id][r["site_id"]] = r[f"q{q.query_id}"]
    sites = sorted(next(iter(least.values()), {}))
    trees = {q.query_id: spanning_tree(links, q.origin, sites) for q in queries}
    policies = sorted({MODES[m][0] for m in modes})
    start: dict[tuple[int, str], dict[int, float]] = {}
    for q in queries:
        own = least[q.query_id]
        for p in policies:
            if p == "relayed":
                start[q.query_id, p] = simulate_messages(own, trees[q.query_id])
            else:
                t = {"none": INF, "origin": own.get(q.origin, INF), "global": min(own.values(), default=INF)}[p]
                start[q.query_id, p] = dict.fromkeys(sites, t)

    def scans(group: tuple, batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        v, s, k = load(batches)
        site = group[0].as_py()
        for (query, policy), cutoffs in start.items():
            own, t = dims[query], cutoffs[site]
            n = int(np.searchsorted(k, t, "right"))
            mine = [s[i][:n] for i in own]
            a, b, c = [v[i][:n] for i in own], k[:n], reduce(np.maximum, mine)
            if key == "query" and t < INF:
                keep = reduce(np.minimum, mine) <= t
                a, b, c = [x[keep] for x in a], b[keep], c[keep]
            kept, scan, ms = _scan(a, b, c, t, stop=policy != "none")
            yield _rows(query, policy, site, [x[kept] for x in a], b[kept], c[kept], scan, ms)

    def grouped(rows: DataFrame, n: int, *by: str):
        """Many rows are dealt to a given number of tasks, or Spark would put groups of much work into one."""
        return (rows.repartition(8 * rows.sparkSession.sparkContext.defaultParallelism, *by) if n > DEALT else rows).groupBy(*by)

    scanned = cut(grouped(held, n_rows, "site_id").applyInArrow(scans, _SCHEMA))
    stats = {(r["query_id"], r["policy"], r["site_id"]): r["n"] for r in scanned.where("n is not null").select("query_id", "policy", "site_id", "n").collect()}

    def merge(group: tuple, batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        every = [b for b in batches if b.num_rows]
        v = list(np.vstack([b.column(4).flatten().to_numpy().reshape(b.num_rows, -1) for b in every]).T)
        k, r = (np.concatenate([b.column(c).to_numpy() for b in every]) for c in (5, 6))
        kept, scan, ms = _scan(v, k, r, INF, stop=group[1].as_py() != "none")
        yield _rows(group[0].as_py(), group[1].as_py(), group[2].as_py(), [x[kept] for x in v], k[kept], r[kept], scan, ms)

    def merges(rows: DataFrame) -> DataFrame:
        return cut(grouped(rows, n_sent, "query_id", "policy", "at").applyInArrow(merge, _SCHEMA))

    n_sent = sum(n[2] for n in stats.values())

    rows = scanned.where("n is null")
    out: dict[tuple[int, str, str], dict] = {}
    wanted = {MODES[m] for m in modes}
    if central := [p for p, m in wanted if m == "central"]:
        merged = merges(rows.where(F.col("policy").isin(central)).withColumn("at", F.lit(-1)))
        for r in merged.where("n is not null").collect():
            out[r["query_id"], r["policy"], "central"] = {"answer": int(r["n"][2]), "merge": r["n"][5], "tests": r["n"][3]}
    if relayed := [p for p, m in wanted if m != "central"]:  # over a network the balanced tree is the overlay's
        spark = cores.sparkSession
        hops = F.broadcast(cut(spark.createDataFrame([(q, s, p, d) for q, t in trees.items() for s, (p, d) in t.items()], "query_id int, at int, parent int, depth int")))  # queries times sites
        now = rows.where(F.col("policy").isin(relayed))
        for depth in range(max(d for t in trees.values() for _, d in t.values()), -1, -1):
            placed = now.join(hops, ["query_id", "at"])
            here = placed.where(F.col("depth") == depth).drop("parent", "depth")
            merged = merges(here)
            for r in merged.where("n is not null").select("query_id", "policy", "at", "n").collect():
                got = out.setdefault((r["query_id"], r["policy"], "relayed"), {"sent": {}, "merge": {}, "tests": 0.0, "answer": 0})
                got["sent"][r["at"]], got["merge"][r["at"]] = int(r["n"][2]), r["n"][5]
                got["tests"] += r["n"][3]
                if depth == 0:
                    got["answer"] = int(r["n"][2])
            if depth:
                up = merged.where("n is null").join(hops, ["query_id", "at"]).withColumn("at", F.col("parent")).drop("parent", "depth")
                now = cut(placed.where(F.col("depth") < depth).drop("parent", "depth").select(*rows.columns).unionByName(up.select(*rows.columns)))

    books = []
    for q in queries:
        tree, k = trees[q.query_id], len(dims[q.query_id])
        for mode in modes:
            policy, how = MODES[mode]
            how = "central" if how == "central" else "relayed"
            own = {s: stats[q.query_id, policy, s] for s in sites}
            got = out.get((q.query_id, policy, how), {"answer": 0, "merge": {} if how == "relayed" else 0.0, "tests": 0.0, "sent": {}})
            scan_ms = {s: n[5] for s, n in own.items()}
            sent = got["sent"] if how == "relayed" else {s: int(n[2]) for s, n in own.items()}
            merge_ms = got["merge"] if how == "relayed" else {q.origin: got["merge"]}
            total, path, hop_rows = model(tree, scan_ms, sent, merge_ms, policy=policy, merge=how, k=k, bandwidth=bandwidth, hop_ms=hop_ms)
            arriving = sum(n for s, n in sent.items() if tree[s][0] is not None and (how == "central" or tree[s][0] == q.origin))
            books.append(
                Ledger(mode, min(n[4] for n in own.values()), int(sum(n[0] for n in own.values())), int(sum(n[1] for n in own.values())), sum(sent.values()), int(sum(n[3] for n in own.values()) + got["tests"]), hop_rows, arriving, got["answer"], sum(scan_ms.values()) + sum(merge_ms.values()), path, total, hop_rows * row_bytes(k), 2 * (len(tree) - 1))
            )
    return books


def averages(books: Sequence[Ledger]) -> dict[str, dict[str, float]]:
    """Per mode the mean of every number, and the speed-up over naive in compute and total time."""
    by: dict[str, list[Ledger]] = defaultdict(list)
    for b in books:
        by[b.mode].append(b)
    out = {m: {k: float(np.mean([x.asdict()[k] for x in own])) for k in own[0].asdict() if k != "mode"} for m, own in by.items()}
    if "naive" in out:
        for m in out.values():
            m["speedup"] = out["naive"]["path_ms"] / max(m["path_ms"], 1e-9)
            m["total_gain"] = out["naive"]["total_ms"] / max(m["total_ms"], 1e-9)
    return out
