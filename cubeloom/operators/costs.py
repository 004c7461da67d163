"""Storage and page costs, in closed form and measured on stored cells."""

from __future__ import annotations

import math
import random
import re
import time

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans.query import CubeQuery
from .cube import HighDimCube

PAGE, INT = 4096, 4


def storage_bound(tuples: int, dims: int, width: int) -> int:
    """Tids at most: every fragment counted as full."""
    return tuples * math.ceil(dims / width) * (2**width - 1)


def storage_exact(tuples: int, widths) -> int:
    return tuples * sum(2**w - 1 for w in widths)


def storage_bytes(units: int, tid_bytes: int = INT) -> int:
    return units * tid_bytes


def measure_array_bytes(tuples: int, values: int = 2) -> int:
    return tuples * INT * (1 + values)


def base_table_bytes(tuples: int, dims: int, measures: int = 2) -> int:
    return tuples * INT * (dims + measures + 1)


def cuboid_count(kind: str, dims: int, width: int = 0) -> int:
    if kind == "fragments":
        full, rest = divmod(dims, width)
        return full * (2**width - 1) + 2**rest - 1
    if kind == "thin":
        return sum(math.comb(dims, i) for i in range(1, width + 1))
    return 2**dims


def growth_factor(width: int) -> float:
    """Storage over that of width 1."""
    return (2**width - 1) / width


def bitmap_wins(tids_in_list: int, tuples: int) -> bool:
    """Whether a bit per tuple takes less than 32 bits per tid of the list."""
    return tuples < 32 * tids_in_list


def expected_cube_rows(tuples: float, cardinality: int, explored: int) -> float:
    """Mean cells of the local cube over uniform independent dimensions, all group-bys counted."""
    return sum(math.comb(explored, k) * cardinality**k * (1 - (1 - cardinality**-k) ** tuples) for k in range(explored + 1))


def io_full_cube(rows: int, pins: int, explored: int) -> int:
    """Pages of the cuboid of all relevant dimensions, read whole."""
    return math.ceil(rows * (pins + explored + 1) * INT / PAGE)


def io_indexed_cuboid(rows: int) -> int:
    """A page for each matching row."""
    return rows


def io_batch(cube: HighDimCube, queries: dict[int, CubeQuery]) -> DataFrame:
    """qid, pin_pages, explore_pages, pages, packed_pages: what each query fetches with nothing cached.

    `pages` charges every list its own pages; `packed_pages` every cuboid's
    lists as if they lay end to end.
    """
    plans = cube.plans(queries)
    pins = [(q, f, m, k) for q, p in plans.items() for f, m, ks in p.pins for k in ks]
    whole = [(q, f, m) for q, p in plans.items() if not p.empty for f, m, _ in p.explores]
    spark, stats = cube.spark, cube.stats()
    pages = F.coalesce(F.sum("pages"), F.lit(0))
    one = stats.join(F.broadcast(spark.createDataFrame(pins, "qid int, frag int, mask int, key long")), ["frag", "mask", "key"]).groupBy("qid").agg(pages.alias("pin_pages"))
    # A cuboid's pages are the same for every query that explores it.
    cuboids = stats.groupBy("frag", "mask").agg(F.sum("pages").alias("pages"), F.ceil(F.sum("n") * INT / PAGE).alias("packed"))
    two = cuboids.join(F.broadcast(spark.createDataFrame(whole, "qid int, frag int, mask int")), ["frag", "mask"]).groupBy("qid").agg(pages.alias("explore_pages"), F.sum("packed").alias("packed"))
    all_ = spark.createDataFrame([(q,) for q in queries], "qid int")
    zero = lambda c: F.coalesce(F.col(c), F.lit(0)).cast("long")
    met = all_.join(one, "qid", "left").join(two, "qid", "left")
    return met.select("qid", zero("pin_pages").alias("pin_pages"), zero("explore_pages").alias("explore_pages"), (zero("pin_pages") + zero("explore_pages")).alias("pages"), (zero("pin_pages") + zero("packed")).alias("packed_pages"))


def random_queries(n: int, dims, cardinality: int, pins: int, explored: int, seed: int = 1) -> dict[int, CubeQuery]:
    """Distinct random dimensions per query, uniform pin values."""
    draw = random.Random(seed)
    out = {}
    for q in range(n):
        picked = draw.sample(list(dims), pins + explored)
        out[q] = CubeQuery({d: draw.randrange(cardinality) for d in picked[:pins]}, tuple(picked[pins:]))
    return out


def measure_build(make, repeat: int = 1) -> float:
    """Best wall seconds of building and counting cells."""
    best = math.inf
    for _ in range(repeat):
        start = time.perf_counter()
        make().cells.write.format("noop").mode("overwrite").save()
        best = min(best, time.perf_counter() - start)
    return best


def measure_queries(cube: HighDimCube, queries: dict[int, CubeQuery]) -> float:
    """Wall seconds per query of one batch."""
    start = time.perf_counter()
    cube.answer_batch(queries).write.format("noop").mode("overwrite").save()
    return (time.perf_counter() - start) / len(queries)


def plan_facts(df: DataFrame) -> dict[str, int]:
    """What a physical plan holds before it runs: exchanges, broadcasts, joins, Python nodes, Cartesian products, scans that prune partitions."""
    text = df._jdf.queryExecution().sparkPlan().toString()
    full = df._jdf.queryExecution().executedPlan().toString()
    count = lambda what, where=full: len(re.findall(what, where))
    return {
        "exchanges": count(r"(?<!Broadcast)(?<!Reused)Exchange (?:hash|range|Single|RoundRobin)"),
        "broadcasts": count(r"BroadcastExchange"),
        "sort_merge_joins": count(r"SortMergeJoin"),
        "python_nodes": count(r"(?:MapInArrow|FlatMapGroupsInArrow|MapInPandas|FlatMapGroupsInPandas|ArrowEvalPython)", text),
        "cartesian_products": count(r"CartesianProduct|BroadcastNestedLoopJoin"),
        "pruned_scans": count(r"PartitionFilters: \[[^\]]"),
    }
