"""Times headline queries; prints one JSON line."""

from __future__ import annotations

import json
import os
import sys
import time

sys.path.insert(0, os.path.dirname(os.path.abspath(__file__)))

from pyspark.sql import SparkSession  # noqa: E402

from cubeloom import workloads as wl  # noqa: E402
from cubeloom.operators import baselines, costs  # noqa: E402
from cubeloom.operators.cube import HighDimCube  # noqa: E402
from cubeloom.sources import fixtures as fx  # noqa: E402

SF = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
CPUS = os.environ.get("BENCH_CPUS", "8")
#: Queries of a batch, as many as the experiments run.
BATCH = int(os.environ.get("BENCH_QUERIES", "1000"))
#: Tuples of the experiment at full scale.
TUPLES = int(os.environ.get("BENCH_TUPLES", "1000000"))


def main() -> None:
    spark = (
        SparkSession.builder.master(f"local[{CPUS}]")
        .config("spark.sql.shuffle.partitions", str(2 * int(CPUS)))
        .config("spark.driver.memory", "12g")
        .config("spark.ui.enabled", "false")
        .config("spark.ui.showConsoleProgress", "false")
        .config("spark.sql.session.timeZone", "UTC")
        .getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    spark.range(1000).selectExpr("sum(id)").collect()
    queries: dict[str, float] = {}
    figures: dict[str, float] = {}

    def timed(name, run):
        start = time.perf_counter()
        out = run()
        queries[name] = round(time.perf_counter() - start, 3)
        return out

    sink = lambda df: df.write.format("noop").mode("overwrite").save()

    # Building, storage and query time by fragment width.
    for config, (dims, skew, pins) in wl.SYNTH.items():
        coded = fx.synth_orders(spark, SF, dims, 10, skew).persist()
        tuples = coded.count()
        warm = HighDimCube.from_codes(coded, fx.synth_dims(dims), [10] * dims, width=1)
        sink(warm.answer_batch(costs.random_queries(20, fx.synth_dims(dims), 10, pins, 2)))  # starts workers and compiles code
        for width in (1, 2, 3, 4):
            cube = HighDimCube.from_codes(coded, fx.synth_dims(dims), [10] * dims, width=width)
            cube.cells.persist()
            timed(f"build_{config}_f{width}", cube.cells.count)
            figures[f"units_per_tuple_{config}_f{width}"] = round(cube.stats().groupBy().sum("n").first()[0] / tuples, 2)
            for explored, name in ((0, "point"), (2, "sub2"), (4, "sub4")):
                qs = costs.random_queries(BATCH, fx.synth_dims(dims), 10, pins, explored, seed=7)
                timed(f"{name}_{config}_f{width}", lambda cube=cube, qs=qs: sink(cube.answer_batch(qs)))
                figures[f"ms_per_query_{name}_{config}_f{width}"] = round(1000 * queries[f"{name}_{config}_f{width}"] / BATCH, 3)
                if explored != 2:
                    pages = costs.io_batch(cube, qs).agg({"pages": "avg"}).first()[0]
                    figures[f"pages_per_query_{name}_{config}_f{width}"] = round(pages, 1)
            cube.evict()
        coded.unpersist()

    # The query experiments at their own scale, and the mean number of cells that they answer.
    for config, widths in (("synth10", (1, 2, 3, 4)), ("synth20", (1, 3))):
        dims, skew, pins = wl.SYNTH[config]
        coded = fx.synth_range(spark, TUPLES, dims, 10, skew, partitions=4 * int(CPUS)).persist()
        coded.count()
        for width in widths:
            cube = HighDimCube.from_codes(coded, fx.synth_dims(dims), [10] * dims, width=width)
            cube.cells.persist()
            label = f"large_{config}_f{width}"
            timed(f"build_{label}", cube.cells.count)
            for explored, name in ((0, "point"), (2, "sub2"), (4, "sub4")):
                qs = costs.random_queries(BATCH, fx.synth_dims(dims), 10, pins, explored, seed=7)
                n = timed(f"{name}_{label}", lambda cube=cube, qs=qs: cube.answer_batch(qs).count())
                figures[f"ms_per_query_{name}_{label}"] = round(1000 * queries[f"{name}_{label}"] / BATCH, 3)
                figures[f"cells_per_query_{name}_{label}"] = round(n / BATCH, 1)
                if explored != 2:
                    figures[f"pages_per_query_{name}_{label}"] = round(costs.io_batch(cube, qs).agg({"pages": "avg"}).first()[0], 1)
            cube.evict()
        coded.unpersist()

    # One query at a time, and the scan that it replaces.
    cube = wl.orders_cube(spark, SF)
    timed("build_orders", cube.cells.count)
    for name in ("point_orders_3", "subcube_orders_q2", "subcube_orders_q4", "fullcube_orders_q3"):
        timed(name, lambda n=name: cube.answer(wl.ORDERS_QUERIES[n]).collect())
    timed("scan_subcube_orders_q4", lambda: baselines.answer_scan(fx.orders_wide(spark, SF), wl.ORDERS_QUERIES["subcube_orders_q4"]).collect())
    emb = wl.emb_cube(spark, SF)
    timed("build_emb64", emb.cells.count)
    for name in ("real_sub_emb_q3_i1", "fullcube_emb_q5"):
        timed(name, lambda n=name: emb.answer(wl.EMB_QUERIES[n]).collect())

    # Growth of the cubes that fragments avoid.
    for k in (3, 5, 7):
        row = timed(f"growth_sales_k{k}", lambda k=k: baselines.cube_cells(fx.sales_wide(spark, SF), fx.GROWTH_DIMS[:k], 5).first())
        figures[f"full_cells_k{k}"], figures[f"iceberg_cells_k{k}"] = row["cells"], row["iceberg_cells"]

    print(json.dumps({"metric": "headline_total", "value": round(sum(queries.values()), 2), "unit": "sec", "queries": queries, "figures": figures, "sf": SF, "batch": BATCH}))


if __name__ == "__main__":
    main()
