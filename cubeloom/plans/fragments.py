"""How dimensions are grouped into fragments, and how wide those should be."""

from __future__ import annotations

import math
from dataclasses import dataclass
from itertools import combinations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


@dataclass(frozen=True)
class FragmentPlan:
    """Groups of dimensions; they cover all dimensions and may overlap."""

    groups: tuple[tuple[str, ...], ...]

    def __post_init__(self):
        if any(not g or len(set(g)) < len(g) for g in self.groups):
            raise ValueError("a fragment needs distinct dimensions, one at least")

    @property
    def dims(self) -> tuple[str, ...]:
        return tuple(dict.fromkeys(d for g in self.groups for d in g))

    @property
    def widths(self) -> tuple[int, ...]:
        return tuple(map(len, self.groups))

    def cuboids(self) -> list[tuple[int, int]]:
        """(fragment, mask) of every stored cuboid; bit i of the mask is the i-th dimension."""
        return [(f, m) for f, g in enumerate(self.groups) for m in range(1, 1 << len(g))]

    def mask(self, frag: int, dims) -> int:
        return sum(1 << i for i, d in enumerate(self.groups[frag]) if d in dims)

    def dims_of(self, frag: int, mask: int) -> list[str]:
        return [d for i, d in enumerate(self.groups[frag]) if mask >> i & 1]

    def holding(self, named) -> FragmentPlan:
        """The fragments, each whole, that hold any of the named dimensions; the first if none is named."""
        unknown = set(named) - set(self.dims)
        if unknown:
            raise KeyError(f"no fragment holds {sorted(unknown)}")
        return FragmentPlan(tuple(g for g in self.groups if set(g) & set(named)) or self.groups[:1])


def group_consecutive(dims, width: int) -> FragmentPlan:
    """Equal groups in the given order; the last may be smaller."""
    dims = list(dims)
    if width < 1:
        raise ValueError("width must be 1 at least")
    return FragmentPlan(tuple(tuple(dims[i : i + width]) for i in range(0, len(dims), width)))


def group_explicit(groups) -> FragmentPlan:
    return FragmentPlan(tuple(map(tuple, groups)))


def cooccurrence(log: DataFrame) -> DataFrame:
    """d1 < d2 and n, the queries of log (qid, dim) that name both."""
    log = log.select("qid", "dim").distinct()
    # The log may be large, however small its pairs are when compressed.
    pairs = log.withColumnRenamed("dim", "d1").hint("merge").join(log.withColumnRenamed("dim", "d2"), "qid").where("d1 < d2")
    return pairs.groupBy("d1", "d2").agg(F.count("*").alias("n"))


def _pairs(log: DataFrame) -> dict[tuple[str, str], int]:
    # One row for each pair of dimensions: as many as the schema has columns, squared.
    return {(r["d1"], r["d2"]): r["n"] for r in cooccurrence(log).collect()}


def group_by_workload(dims, log: DataFrame, width: int) -> FragmentPlan:
    """Dimensions that queries name together share a fragment: groups merge while their pairs are the heaviest and fit."""
    n = _pairs(log)
    groups = [[d] for d in dims]
    together = lambda a, b: sum(n.get((min(x, y), max(x, y)), 0) for x in a for y in b)
    while True:
        best = max(((together(a, b), -i, -j) for (i, a), (j, b) in combinations(enumerate(groups), 2) if len(a) + len(b) <= width), default=(0, 0, 0))
        if not best[0]:
            break
        i, j = -best[1], -best[2]
        groups[i] += groups.pop(j)
    # What no query joins fills up groups of the width.
    single = [g[0] for g in groups if len(g) == 1]
    groups = [g for g in groups if len(g) > 1] + [single[i : i + width] for i in range(0, len(single), width)]
    return FragmentPlan(tuple(tuple(g) for g in groups))


def group_overlapping(dims, log: DataFrame, width: int, budget: int) -> FragmentPlan:
    """A workload grouping, and up to `budget` more fragments for the heaviest sets of `width` dimensions that it splits."""
    base = group_by_workload(dims, log, width)
    n = _pairs(log)
    named = sorted({d for p in n for d in p})
    weight = lambda s: sum(n.get(p, 0) for p in combinations(sorted(s), 2))
    split = [s for s in combinations(named, width) if weight(s) and not any(set(s) <= set(g) for g in base.groups)]
    more = sorted(split, key=lambda s: (-weight(s), s))[:budget]
    return FragmentPlan((*base.groups, *more))


def group_by_cardinality(cardinality: dict[str, int], width: int) -> FragmentPlan:
    """Large dimensions in different fragments, so that no fragment's finest cuboid explodes."""
    order = sorted(cardinality, key=lambda d: (-cardinality[d], d))
    k = math.ceil(len(order) / width)
    groups: list[list[str]] = [[] for _ in range(k)]
    for i, d in enumerate(order):
        turn, at = divmod(i, k)
        groups[at if turn % 2 == 0 else k - 1 - at].append(d)
    return FragmentPlan(tuple(tuple(g) for g in groups if g))


def advise_width(tuples: int, dims: int, cardinality: int, pins: int, explored: int, budget_bytes: int, most: int = 6) -> list[dict]:
    """Storage and expected tids fetched by a random query for every width; `best` marks the cheapest that the budget allows."""
    out = []
    for f in range(1, most + 1):
        groups = math.ceil(dims / f)
        units = tuples * sum(2 ** min(f, dims - f * g) - 1 for g in range(groups))
        # A pin's list shortens with each further pin that lands in its fragment.
        beside = max(0, pins - 1) * (f - 1) / max(1, dims - 1)
        fetched = pins / (1 + beside) * tuples * cardinality ** -(1 + beside)
        whole = explored / (1 + max(0, explored - 1) * (f - 1) / max(1, dims - 1)) * tuples
        out.append({"width": f, "units": units, "bytes": 4 * units, "growth": (2**f - 1) / f, "point_tids": fetched, "subcube_tids": fetched + whole, "best": False})
    fits = [o for o in out if o["bytes"] <= budget_bytes] or out[:1]
    # Beyond 4 storage outgrows the width itself.
    min((o for o in fits if o["growth"] < max(o["width"], 1.01)), key=lambda o: o["subcube_tids"])["best"] = True
    return out
