"""Cubes and query batches of the experiments, kept once per session and data folder."""

from __future__ import annotations

from functools import reduce

from pyspark import StorageLevel
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .operators.build import cell_stats
from .operators.costs import random_queries
from .operators.cube import HighDimCube
from .plans.fragments import FragmentPlan, group_consecutive
from .plans.query import CubeQuery, Range
from .sources import fixtures as fx

_cubes: dict[tuple, HighDimCube] = {}


def _kept(spark: SparkSession, sf: str, name: tuple, make, cells: bool = True) -> HighDimCube:
    """Kept with its cells, or, where few queries share them, without."""
    key = (spark.sparkContext.applicationId, sf, *name)
    if key not in _cubes:
        _cubes[key] = make().cache() if cells else make()
    return _cubes[key]


def orders_cube(spark: SparkSession, sf: str, width: int = 3, dims=fx.ORDERS_DIMS, plan: FragmentPlan | None = None) -> HighDimCube:
    return _kept(spark, sf, ("orders", width, tuple(dims), plan), lambda: HighDimCube.build(fx.orders_wide(spark, sf), dims, ["cents"], plan, width))


def sales_cube(spark: SparkSession, sf: str, width: int = 3, dims=fx.SALES_DIMS, named=None) -> HighDimCube:
    """All fragments, or those, each whole, that hold the named dimensions: queries that name no others read no more."""
    plan = group_consecutive(dims, width)
    plan = plan if named is None else plan.holding(named)

    def make():
        # Six tables are joined once; values, codes and measures are read from the result.
        wide = fx.sales_wide(spark, sf).select("tid", *plan.dims, "qty", "cents").persist(StorageLevel.DISK_ONLY)
        return HighDimCube.build(wide, plan.dims, ["qty", "cents"], plan)

    return _kept(spark, sf, ("sales", plan), make, cells=named is None)


def events_cube(spark: SparkSession, sf: str, width: int = 3) -> HighDimCube:
    return _kept(spark, sf, ("events", width), lambda: HighDimCube.build(fx.events_dims(spark, sf), fx.EVENTS_DIMS, ["cents"], None, width))


def emb_cube(spark: SparkSession, sf: str, n: int = 64, width: int = 3) -> HighDimCube:
    dims = ("label", *[f"d{i}" for i in range(n)])
    return _kept(spark, sf, ("emb", n, width), lambda: HighDimCube.build(fx.emb_bins(spark, sf, n), dims, [], None, width))


def doc_cube(spark: SparkSession, sf: str, terms: int = 96, width: int = 3) -> HighDimCube:
    def make():
        named = fx.frequent_terms(spark, sf, terms)
        wide = fx.doc_terms(spark, sf, named)
        wide = wide.select("tid", "lang", "source", "quality", "toxic", "len_bin", *[F.col(f"t_{t}").alias(f"t{i + 1}") for i, t in enumerate(named)])
        return HighDimCube.build(wide, [c for c in wide.columns if c != "tid"], [], None, width)

    return _kept(spark, sf, ("doc", terms, width), make)


def synth_cube(spark: SparkSession, sf: str, dims: int, cardinality: int, skew: float, width: int, table: str = "orders") -> HighDimCube:
    make = fx.synth_orders if table == "orders" else fx.synth_lineitem
    return _kept(spark, sf, ("synth", table, dims, cardinality, skew, width), lambda: HighDimCube.from_codes(make(spark, sf, dims, cardinality, skew), fx.synth_dims(dims), [cardinality] * dims, None, width))


# ------------------------------------------------------------------ query fixtures

Q = CubeQuery
_Q2 = {"status": "F", "oyear": 1997}
ORDERS_QUERIES: dict[str, CubeQuery] = {
    "point_orders_1": Q({"status": "F", "priority": "1-URGENT"}),
    "point_orders_2": Q({"status": "F", "oyear": 1997, "segment": "BUILDING"}),
    "point_orders_3": Q({"status": "F", "priority": "1-URGENT", "oyear": 1997, "segment": "BUILDING"}, (), ("count", "sum(cents)", "avg(cents)")),
    "point_single_fragment": Q({"status": "F", "priority": "1-URGENT"}),
    "point_empty": Q({"region": "ASIA", "nation": "NATION_0"}),
    "apex_orders": Q({}, (), ("count", "sum(cents)")),
    "subcube_orders_q1": Q({"status": "O", "segment": "MACHINERY"}, ("oyear",)),
    "subcube_orders_q2": Q(_Q2, ("omonth", "region")),
    "subcube_avg_orders": Q(_Q2, ("omonth", "region"), ("sum(cents)", "avg(cents)", "min(cents)", "max(cents)")),
    "subcube_orders_q4": Q({"status": "P", "priority": "5-LOW", "region": "EUROPE"}, ("oyear", "odow", "segment", "price_bin")),
    "mixed_fragment_orders": Q({"priority": "2-HIGH"}, ("status", "oyear")),
    "fullcube_orders_q2": Q({}, ("priority", "nation")),
    "fullcube_orders_q3": Q({}, ("status", "segment", "price_bin")),
    "measures_all_orders": Q({"status": "F"}, ("priority",), ("count", "sum(cents)", "avg(cents)", "min(cents)", "max(cents)", "var_pop(cents)", "stddev_pop(cents)", "count_distinct(cents)", "median(cents)", "percentile(cents,0.25)")),
    "drill_orders": Q(_Q2, ("omonth", "region")).drill("priority"),
    "roll_orders": Q(_Q2, ("omonth", "region")).roll("region"),
    "slice_orders": Q(_Q2, ("omonth", "region")).slice("region", "ASIA"),
    "dice_orders": Q(_Q2, ("omonth", "region")).dice("status", ["F", "O"]),
    "range_pin_orders": Q(_Q2, ("omonth", "region")).between("oyear", 1996, 1998),
}
SALES_QUERIES: dict[str, CubeQuery] = {
    "point_sales_1": Q({"returnflag": "R", "linestatus": "F"}, (), ("count", "sum(qty)", "sum(cents)", "avg(cents)")),
    "point_sales_2": Q({"returnflag": "R", "linestatus": "F", "ship_year": 1998}, (), ("count", "sum(qty)", "sum(cents)", "avg(cents)")),
    "point_sales_3": Q({"returnflag": "R", "linestatus": "F", "ship_year": 1998, "brand": "Brand#5"}, (), ("count", "sum(qty)", "sum(cents)")),
    "point_avg_sales": Q({"ship_year": 1997, "segment": "BUILDING"}, (), ("avg(qty)", "avg(cents)")),
    "subcube_sales_q1": Q({"returnflag": "R", "linestatus": "F"}, ("ship_month",)),
    "subcube_sales_q2": Q({"returnflag": "R", "linestatus": "F"}, ("ship_month", "ptype"), ("count", "sum(qty)")),
    "subcube_sales_q4": Q({"returnflag": "R", "linestatus": "F"}, ("ship_month", "ptype", "qty_bin", "segment")),
    "drill6_sales": Q({"returnflag": "R", "linestatus": "F", "segment": "BUILDING"}, ("ship_year", "ptype", "cust_region")),
}
EVENTS_QUERIES: dict[str, CubeQuery] = {
    "point_events_1": Q({"event_type": "click", "is_weekend": 1}, (), ("count", "sum(cents)")),
    "subcube_events_q2": Q({"event_type": "click", "is_weekend": 1}, ("hour", "user_mod"), ("count", "sum(cents)")),
}
EMB_QUERIES: dict[str, CubeQuery] = {
    "fullcube_emb_q5": Q({}, ("d0", "d10", "d20", "d30", "d40")),
    "real_full_emb_q5": Q({}, ("label", "d5", "d15", "d25", "d35")),
    "real_sub_emb_q3_i1": Q({"label": 3}, ("d1", "d2", "d3")),
}
DOC_QUERIES: dict[str, CubeQuery] = {
    "real_sub_doc_q3_i1": Q({"lang": "en"}, ("t1", "t2", "t3")),
    "null_dims_doc": Q({"toxic": None}, ("quality", "len_bin")),
}

#: (dimensions, skew, pins) of the two query experiments.
SYNTH = {"synth10": (10, 0, 4), "synth20": (20, 1, 3)}


def synth_queries(config: str, explored: int, n: int = 50) -> dict[int, CubeQuery]:
    dims, _, pins = SYNTH[config]
    return random_queries(n, fx.synth_dims(dims), 10, pins, explored, seed=1000 + 10 * dims + explored)


def batch(spark: SparkSession, sf: str, config: str, explored: int, width: int = 3, n: int = 50) -> DataFrame:
    """qid, mask, v0.. (the explored values), n."""
    dims, skew, _ = SYNTH[config]
    cube = synth_cube(spark, sf, dims, 10, skew, width)
    out = cube.answer_batch(synth_queries(config, explored, n))
    values = [F.when(F.col("codes")[i] > 0, F.col("codes")[i] - 1).alias(f"v{i}") for i in range(explored)]
    return out.select("qid", F.col("mask").cast("int").alias("mask"), *values, "n")


def cells_by_value(cube: HighDimCube, cells: DataFrame | None = None) -> DataFrame:
    """frag, mask, cell (values joined by |), n."""
    cells = cube.cells if cells is None else cells
    stats = cell_stats(cells)
    plan = cube.layout.plan
    text = F.lit(None).cast("string")
    for f, m in plan.cuboids():
        dims = plan.dims_of(f, m)
        joined = F.concat_ws("|", *[cube.value_of(d, F.try_element_at("codes", F.lit(i + 1))).cast("string") for i, d in enumerate(dims)])
        text = F.when((F.col("frag") == f) & (F.col("mask") == m), joined).otherwise(text)
    return stats.select("frag", "mask", text.alias("cell"), "n")


def plan_sizes(cube: HighDimCube) -> DataFrame:
    """cuboids, units and cells of a store."""
    s = cube.stats()
    return s.agg(F.count_distinct("frag", "mask").alias("cuboids"), F.sum("n").alias("units"), F.count("*").alias("cells"))


def stack(rows: list[DataFrame]) -> DataFrame:
    return reduce(DataFrame.unionByName, rows)


__all__ = ["Range", "group_consecutive"]
