"""Query workloads: random subspaces of one size from random origins."""

from __future__ import annotations

import random
from collections.abc import Sequence
from dataclasses import dataclass

from ..functions.space import subspaces


@dataclass(frozen=True)
class Query:
    query_id: int
    dims: tuple[str, ...]
    origin: int


def queries(names: Sequence[str], k: int, sites: Sequence[int], count: int = 100, seed: int = 7) -> list[Query]:
    """All subspaces of size k are equally likely, and so are all sites."""
    draw, every = random.Random(seed), subspaces(names, k)
    return [Query(i, draw.choice(every), draw.choice(list(sites))) for i in range(count)]
