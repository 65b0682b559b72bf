"""Which form answers a front query, and why.

Rewrites on DataFrames (Catalyst takes no rules from Python): repeated
dimensions go; one and two dimensions have closed forms; constant dimensions
don't matter to a front; a stored core answers a query over its own source if
the query's dimensions are its and the filters are the same, or only add upper
bounds on its dimensions; the cutoff becomes a literal; the merge follows the
expected size.
"""

from __future__ import annotations

import math
from collections.abc import Mapping, Sequence
from dataclasses import dataclass, field

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.space import Scaling, Space
from ..operators.front import front
from ..sources.corestore import CoreStore
from .cutoff import global_cutoff
from .engine import subspace_front

ONE_TASK_ROWS = 100_000
LOW_CARDINALITY = 0.2


@dataclass
class Plan:
    dims: tuple[str, ...]
    strategy: str
    reasons: list[str] = field(default_factory=list)
    estimate: float = 0.0
    cutoff: float | None = None

    def __str__(self) -> str:
        return "\n".join([f"front of {', '.join(self.dims)}: {self.strategy}", *[f"  - {r}" for r in self.reasons], f"  expected rows: {self.estimate:.0f}", *([f"  cutoff: {self.cutoff:.6g}"] if self.cutoff is not None else [])])


def expected_front(n: int, k: int) -> float:
    """Of n independent rows without ties: (ln n)**(k-1) / (k-1)!."""
    return math.log(max(n, 2)) ** (k - 1) / math.factorial(k - 1)


def choose(bound: DataFrame, space: Space, dims: Sequence[str]) -> Plan:
    own = space.subspace(dims)
    plan = Plan(tuple(d.name for d in own), "")
    if len(own) < len(dims):
        plan.reasons.append("repeated dimensions dropped")
    found = bound.agg(F.count("*").alias("n"), *[f(d.column).alias(f"{p}{i}") for i, d in enumerate(own) for p, f in (("l", F.min), ("h", F.max))], F.approx_count_distinct(F.struct(*[d.column for d in own])).alias("v")).first()
    varying = tuple(d for i, d in enumerate(own) if found[f"l{i}"] != found[f"h{i}"])
    if varying and len(varying) < len(own):
        plan.reasons.append("constant dimensions dropped; a core over them would keep every row")
        own = varying
        plan.dims = tuple(d.name for d in own)
    plan.estimate = expected_front(found["n"], len(own))
    if len(own) == 1:
        plan.strategy = "one"
    elif len(own) == 2:
        plan.strategy = "two"
    else:
        plan.strategy = "fold" if plan.estimate > ONE_TASK_ROWS or len(own) < 5 else "cross"
        plan.cutoff = global_cutoff(bound, space, Scaling.bounds(bound, space), plan.dims) if found["n"] else None
        if found["n"] and found["v"] < LOW_CARDINALITY * found["n"]:
            plan.reasons.append(f"about {found['v']} distinct vectors for {found['n']} rows: dominance once a vector")
    return plan


def explain_front(bound: DataFrame, space: Space, dims: Sequence[str]) -> str:
    return str(choose(bound, space, dims))


def run(bound: DataFrame, space: Space, dims: Sequence[str]) -> DataFrame:
    plan = choose(bound, space, dims)
    return front(bound, space, plan.dims, algorithm=plan.strategy)


def upper_bounds(space: Space, bounds: Mapping[str, float]):
    """The filter dim <= c for each entry, on the columns of the space."""
    out = F.lit(True)
    for name, high in bounds.items():
        out = out & (F.col(space[name].column) <= F.lit(float(high)))
    return out


def reusable(store: CoreStore, dims: Sequence[str], source_filter: str | None, query_filter: str | None) -> bool:
    """Whether the store's core may answer: its dimensions, and the very filter it was built under.

    Upper bounds on its dimensions may come on top (``answer_from``); any other
    filter may need rows that only filtered rows had beaten.
    """
    return set(dims) <= set(store.space.names) and source_filter == query_filter


def answer_from(store: CoreStore, dims: Sequence[str], bounds: Mapping[str, float] | None = None, **options) -> DataFrame:
    """A front from the stored core, under upper bounds on its dimensions."""
    cores = store.read()
    if bounds:
        cores = cores.where(upper_bounds(store.space, bounds))
    return subspace_front(cores, store.space, store.scaling, dims, **({"mode": "GTTM"} | options)).rows
