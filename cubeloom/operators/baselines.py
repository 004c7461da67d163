"""What fragment cubes are compared with."""

from __future__ import annotations

import math
from functools import reduce
from itertools import combinations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans.query import CubeQuery, Range
from .cubing import builtin_cube, mask_of, pack_codes, packed_cube
from .measures import Measure


def full_cube(df: DataFrame, dims, aggregates=None) -> DataFrame:
    return builtin_cube(df, dims, aggregates)


def iceberg_cube(df: DataFrame, dims, min_support: int) -> DataFrame:
    return builtin_cube(df, dims).where(F.col("n") >= min_support)


def thin_cube(df: DataFrame, dims, k: int) -> DataFrame:
    """All cuboids of 1 to k dimensions: mask, dims, n; each from one scan's grouping sets, in chunks."""
    dims = list(dims)
    sets = [s for i in range(1, k + 1) for s in combinations(dims, i)]
    parts = []
    for at in range(0, len(sets), 64):
        chunk = sets[at : at + 64]
        parts.append(df.groupingSets([[F.col(d) for d in s] for s in chunk], *[F.col(d) for d in dims]).agg(mask_of(dims), F.count("*").alias("n")).select("mask", *dims, "n"))
    return reduce(DataFrame.union, parts)


def thin_supports(query: CubeQuery, k: int) -> bool:
    """Whether a cube of at most k dimensions holds the query's cuboid."""
    return len(query.pins) + len(query.explore) <= k


def quotient_cube(df: DataFrame, dims) -> DataFrame:
    """Upper bounds of the classes of cells that cover the same tuples: mask, dims, n.

    A cell is its class's upper bound if no dimension that it leaves open is
    constant over its tuples.
    """
    return _spans(df, dims).where(_is_bound(len(dims))).select("mask", *dims, "n")


def _spans(df: DataFrame, dims) -> DataFrame:
    """Cells with each dimension's span over their tuples; from distinct combinations, so that only these are expanded to 2^d group-bys."""
    finest = df.groupBy(*dims).agg(F.count("*").alias("_n"))
    # Grouped columns are replaced in the output of cube, so the spans are over copies.
    copies = finest.select("_n", *dims, *[F.col(d).alias(f"_x{i}") for i, d in enumerate(dims)])
    known = lambda i: F.coalesce(F.sum(F.when(F.col(f"_x{i}").isNotNull(), F.col("_n"))), F.lit(0))
    spans = [x for i in range(len(dims)) for x in (F.min(f"_x{i}").alias(f"_lo{i}"), F.max(f"_x{i}").alias(f"_hi{i}"), known(i).alias(f"_c{i}"))]
    return copies.cube(*dims).agg(mask_of(dims), F.coalesce(F.sum("_n"), F.lit(0)).alias("n"), *spans)


def _is_bound(k: int):
    """Whether no dimension of the first k that a cell leaves open is constant over its tuples."""
    open_and_constant = reduce(
        lambda a, b: a | b,
        [(F.col("mask").bitwiseAND(F.lit(1 << i)) == 0) & ((F.col(f"_lo{i}") == F.col(f"_hi{i}")) & (F.col(f"_c{i}") == F.col("n")) | (F.col(f"_c{i}") == 0)) for i in range(k)],
    )
    return ~F.coalesce(open_and_constant, F.lit(False))


def _growth(cells: DataFrame, dims, widths, counts) -> DataFrame:
    """One row per width k: dims (k), and counts(k) by name over the cells; those of the first k dimensions are the cells of a cube that group no other."""
    row = cells.agg(*[F.count_if((F.col("mask") < 1 << k) & cond).alias(f"{name}_{k}") for k in widths for name, cond in counts(k).items()])
    names = list(counts(widths[0]))
    return row.select(F.inline(F.array(*[F.struct(F.lit(k).alias("dims"), *[F.col(f"{name}_{k}").alias(name) for name in names]) for k in widths])))


def quotient_growth(df: DataFrame, dims, widths) -> DataFrame:
    """dims, classes: the quotient cube's size over the first k dimensions, for each k of widths, from one cube."""
    dims = list(dims)[: max(widths)]
    return _growth(_spans(df, dims), dims, widths, lambda k: {"classes": _is_bound(k)})


def cube_growth(df: DataFrame, dims, widths, min_support: int, weight: str | None = None) -> DataFrame:
    """dims, cells, iceberg_cells: the sizes of the (iceberg) cubes over the first k dimensions, for each k of widths, from one cube.

    weight names a column that says how many tuples a row stands for.
    """
    dims = list(dims)[: max(widths)]
    finest = df.groupBy(*dims).agg((F.sum(weight) if weight else F.count("*")).alias("_n"))
    cells = finest.cube(*dims).agg(mask_of(dims), F.coalesce(F.sum("_n"), F.lit(0)).alias("n"))
    return _growth(cells, dims, widths, lambda k: {"cells": F.lit(True), "iceberg_cells": F.col("n") >= min_support})


def packed_growth(counted: DataFrame, dims: int, bits: int, widths, min_support: int) -> DataFrame:
    """The same from combinations (n, codes), whose codes are packed in one long for the cube."""
    cells = packed_cube(counted.select(pack_codes(F.col("codes"), dims, bits).alias("key"), "n"), dims, bits)
    return _growth(cells, range(dims), widths, lambda k: {"cells": F.lit(True), "iceberg_cells": F.col("n") >= min_support})


def condensed_sizes(df: DataFrame, dims) -> DataFrame:
    """Cells of the full cube, those of several tuples, and the single tuples that stand for all others."""
    copies = df.select("tid", *dims)
    cells = copies.cube(*dims).agg(F.count("*").alias("n"), F.min("tid").alias("tid"))
    return cells.agg(
        F.count("*").alias("cells"), F.count_if(F.col("n") > 1).alias("shared_cells"), F.count_if(F.col("n") == 1).alias("single_cells"), F.count_distinct(F.when(F.col("n") == 1, F.col("tid"))).alias("base_tuples")
    ).withColumn("condensed", F.col("shared_cells") + F.col("base_tuples"))


def condensed_cube(df: DataFrame, dims) -> DataFrame:
    """A condensed cube as it is stored: single, masks, dims, n.

    Cells of several tuples stand for themselves, under their one mask.  A tuple
    that is alone in some cells is stored once, with the least sets of
    dimensions that tell it from all others; it is alone under all wider ones.
    """
    copies = df.select(F.col("tid").alias("_tid"), *dims)
    cells = copies.cube(*dims).agg(mask_of(dims), F.count("*").alias("n"), F.min("_tid").alias("_tid"))
    shared = cells.where("n > 1").select(F.lit(False).alias("single"), F.array("mask").alias("masks"), *dims, "n")
    # A tuple has at most 2^d masks, whatever the table's size.
    alone = cells.where("n = 1").groupBy("_tid").agg(F.collect_set("mask").alias("all"))
    within = lambda m: F.exists("all", lambda o: (o != m) & (o.bitwiseAND(m) == o))
    least = alone.select("_tid", F.filter("all", lambda m: ~within(m)).alias("masks"))
    return shared.union(copies.join(least, "_tid").select(F.lit(True), F.array_sort("masks"), *dims, F.lit(1).cast("long")))


def condensed_cells(stored: DataFrame, dims, only: int | None = None) -> DataFrame:
    """mask, dims, n: the full cube, or one of its cuboids, from a condensed one."""
    whole = F.sequence(F.lit(0), F.lit((1 << len(dims)) - 1))
    told = F.filter(whole, lambda m: F.exists("masks", lambda o: o.bitwiseAND(m) == o))
    masks = F.when(F.col("single"), told).otherwise(F.col("masks"))
    rows = stored.select(F.explode(masks).alias("mask"), *dims, "n")
    if only is not None:
        rows = rows.where(F.col("mask") == only)
    return rows.select("mask", *[F.when(F.col("mask").bitwiseAND(F.lit(1 << i)) != 0, F.col(d)).alias(d) for i, d in enumerate(dims)], "n")


def cuboid_sizes(df: DataFrame, dims) -> dict[int, int]:
    """About how many cells every cuboid has, by mask: sketches, in one pass."""
    masks = range(1, 1 << len(dims))
    sketch = lambda m: F.approx_count_distinct(F.struct(*[d for i, d in enumerate(dims) if m >> i & 1]))
    row = df.agg(*[sketch(m).alias(str(m)) for m in masks]).first()
    return {0: 1} | {m: row[str(m)] for m in masks}


def choose_cuboids(sizes: dict[int, int], more: int) -> list[int]:
    """Masks to store: the finest cuboid, then one by one that which saves the most rows read over all cuboids that it can answer."""
    top = max(sizes)
    cost = {m: sizes[top] for m in sizes}
    chosen = [top]
    for _ in range(more):
        saved = lambda v: sum(max(0, cost[m] - sizes[v]) for m in sizes if m & v == m)
        best = max((m for m in sizes if m not in chosen), key=lambda v: (saved(v), -v), default=None)
        if best is None or not saved(best):
            break
        chosen.append(best)
        cost = {m: min(c, sizes[best]) if m & best == m else c for m, c in cost.items()}
    return chosen


def partial_cube(df: DataFrame, dims, more: int) -> dict[int, DataFrame]:
    """The chosen cuboids, by mask: their dimensions and n; coarser ones from the finest."""
    dims = list(dims)
    named = lambda m: [d for i, d in enumerate(dims) if m >> i & 1]
    top, *others = choose_cuboids(cuboid_sizes(df, dims), more)
    finest = materialise_cuboid(df, dims)
    return {top: finest} | {m: finest.groupBy(*named(m)).agg(F.sum("n").alias("n")) for m in others}


def partial_answers(views: dict[int, DataFrame], sizes: dict[int, int], dims, masks=None) -> DataFrame:
    """mask, dims, n of cuboids (all if not named), each from the smallest stored one that holds its dimensions."""
    dims = list(dims)
    kinds = dict(views[max(views)].dtypes)
    served: dict[int, list[int]] = {}
    for m in sizes if masks is None else masks:
        served.setdefault(min((v for v in views if v & m == m), key=lambda v: (sizes[v], v)), []).append(m)
    parts = []
    for v, wanted in served.items():
        own = [d for i, d in enumerate(dims) if v >> i & 1]
        sets = [[F.col(d) for i, d in enumerate(dims) if m >> i & 1] for m in wanted]
        mask = sum((F.when(F.grouping(d) == 0, F.lit(1 << dims.index(d))).otherwise(F.lit(0)) for d in own), F.lit(0))
        rows = views[v].groupingSets(sets, *own).agg(mask.cast("int").alias("mask"), F.sum("n").alias("n")) if own else views[v].select(F.lit(0).alias("mask"), "n")
        parts.append(rows.where("n is not null").select("mask", *[F.col(d) if d in own else F.lit(None).cast(kinds[d]).alias(d) for d in dims], "n"))
    return reduce(DataFrame.union, parts)


def sharing_cube_size(tuples: int, dims: int, cardinality: int) -> float:
    """Growth law of a cube that shares prefixes and suffixes; its exponent rises with the number of dimensions."""
    return tuples ** (1 + 1 / math.log(cardinality, dims))


def approx_cube(df: DataFrame, dims, fraction: float, seed: int = 7) -> DataFrame:
    """Cells of a sample, counts scaled: an estimate, unlike all else here."""
    return builtin_cube(df.sample(fraction, seed), dims).withColumn("n", F.round(F.col("n") / fraction).cast("long"))


def pinned(df: DataFrame, query: CubeQuery) -> DataFrame:
    for d, v in query.pins.items():
        if isinstance(v, Range):
            df = df.where(F.col(d).between(v.low, v.high))
        elif isinstance(v, (list, tuple, set, frozenset)):
            df = df.where(F.col(d).isin(list(v)))
        else:
            df = df.where(F.col(d).eqNullSafe(F.lit(v)))
    return df


def answer_scan(df: DataFrame, query: CubeQuery) -> DataFrame:
    """The same answer by reading the table: filter, then cube."""
    wanted = [Measure.parse(m) for m in query.measures]
    rows = pinned(df, query)
    if not query.explore:
        out = rows.agg(F.count("*").alias("_n"), *[m.column() for m in wanted]).where("_n > 0").drop("_n")
        return out
    names = [m.alias for m in wanted]
    return rows.cube(*query.explore).agg(mask_of(query.explore), F.count("*").alias("_n"), *[m.column() for m in wanted]).where("_n > 0").select("mask", *query.explore, *names)


def materialise_cuboid(df: DataFrame, dims) -> DataFrame:
    return df.groupBy(*dims).agg(F.count("*").alias("n"))


def materialised_answer(cuboid: DataFrame, query: CubeQuery) -> DataFrame:
    """From the finest stored cuboid of all relevant dimensions, read whole and filtered."""
    rows = pinned(cuboid, query)
    return rows.cube(*query.explore).agg(mask_of(query.explore), F.sum("n").alias("n")).where("n is not null").select("mask", *query.explore, "n")


def cube_cells(df: DataFrame, dims, min_support: int = 1) -> DataFrame:
    """One row: cells of the (iceberg) cube."""
    cells = df.cube(*dims).agg(F.count("*").alias("n"))
    return cells.agg(F.count("*").alias("cells"), F.count_if(F.col("n") >= min_support).alias("iceberg_cells"))
