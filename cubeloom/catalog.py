"""Registered queries of the engine, and the SQL that they are held against."""

from __future__ import annotations

import tempfile
import uuid
from itertools import combinations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import workloads as wl
from .functions import codecs
from .operators import baselines, build, coding, costs, cubing, measures, relational
from .operators.cube import HighDimCube
from .plans import fragments, oracles
from .plans.query import CubeQuery, parse_text
from .sources import fixtures as fx
from .sources import generator
from .streaming import maintain

QUERIES: dict = dict(relational.QUERIES)
ORACLES: dict[str, str] = dict(relational.ORACLES)


def add(name: str, run, sql: str | None = None) -> None:
    QUERIES[name] = run
    if sql:
        ORACLES[name] = sql


# ------------------------------------------------------------- cube queries


def _answers(queries: dict, cube, base: str) -> None:
    for name, q in queries.items():
        add(name, lambda spark, sf, q=q: cube(spark, sf).answer(q), oracles.answer_sql(base, q))


_answers(wl.ORDERS_QUERIES, wl.orders_cube, fx.ORDERS_SQL)
_answers(wl.EVENTS_QUERIES, wl.events_cube, fx.EVENTS_SQL)
_answers(wl.EMB_QUERIES, wl.emb_cube, fx.emb_sql([f"d{i}" for i in range(64)]))
for _name, _q in wl.SALES_QUERIES.items():
    add(_name, lambda spark, sf, q=_q: wl.sales_cube(spark, sf, named=(*q.pins, *q.explore)).answer(q), oracles.answer_sql(fx.SALES_SQL, _q))
_doc_base, _doc_ranked = fx.doc_sql(3)
for _name, _q in wl.DOC_QUERIES.items():
    add(_name, lambda spark, sf, q=_q: wl.doc_cube(spark, sf).answer(q), oracles.answer_sql(_doc_base, _q).replace("WITH base AS", f"WITH ranked AS MATERIALIZED ({_doc_ranked}), base AS", 1))


def _small(name: str, make, dims, q: CubeQuery, base: str) -> None:
    def run(spark, sf):
        return HighDimCube.build(make(spark, sf), dims).answer(q)

    add(name, run, oracles.answer_sql(base, q))


_small("subcube_pages", fx.page_features, ("scheme", "suffix", "page_lang", "has_query", "has_fragment"), CubeQuery({"has_query": 0}, ("suffix", "page_lang")), fx.PAGES_SQL)
_small("subcube_conversations", fx.conv_features, ("role", "turn", "len_bin"), CubeQuery({"role": "user"}, ("turn", "len_bin")), fx.CONV_SQL)
_small("subcube_parts", fx.part_dims, ("brand", "ptype", "size", "w1", "w2"), CubeQuery({"w1": "blue"}, ("brand", "ptype")), fx.PART_SQL)

_Q2, _Q4 = wl.ORDERS_QUERIES["subcube_orders_q2"], wl.ORDERS_QUERIES["subcube_orders_q4"]
for _way in ("pruned", "forward"):
    add(f"subcube_orders_q4_{_way}", lambda spark, sf, w=_way: wl.orders_cube(spark, sf).answer(_Q4, explore=w), oracles.answer_sql(fx.ORDERS_SQL, _Q4))
for _name in ("mixed_fragment_orders", "subcube_orders_q4", "range_pin_orders"):
    add(f"{_name}_fused", lambda spark, sf, q=wl.ORDERS_QUERIES[_name]: wl.orders_cube(spark, sf).answer(q, explore="fused"), oracles.answer_sql(fx.ORDERS_SQL, wl.ORDERS_QUERIES[_name]))
_text = "pin status=F, oyear=1997; explore omonth, region; measure count"
add("sql_subcube", lambda spark, sf: wl.orders_cube(spark, sf).answer(parse_text(_text)), oracles.answer_sql(fx.ORDERS_SQL, _Q2))
add(
    "pivot_orders",
    lambda spark, sf: wl.orders_cube(spark, sf).pivot(CubeQuery({"oyear": 1997}, ("segment", "status")), "segment", "status", ["F", "O", "P"]),
    f"SELECT segment, nullif(count(*) FILTER (status = 'F'), 0) AS \"F\", nullif(count(*) FILTER (status = 'O'), 0) AS \"O\", nullif(count(*) FILTER (status = 'P'), 0) AS \"P\" FROM ({fx.ORDERS_SQL}) WHERE oyear = 1997 GROUP BY segment",
)
add("merge_orders", lambda spark, sf: wl.orders_cube(spark, sf).merge_base(wl.ORDERS_QUERIES["point_orders_3"]), f"SELECT tid FROM ({fx.ORDERS_SQL}) WHERE {oracles.where(wl.ORDERS_QUERIES['point_orders_3'])}")
add("localbase_orders", lambda spark, sf: wl.orders_cube(spark, sf).local_base(_Q2), f"SELECT tid, omonth, region FROM ({fx.ORDERS_SQL}) WHERE {oracles.where(_Q2)}")
add("scan_orders_q2", lambda spark, sf: baselines.answer_scan(fx.orders_wide(spark, sf), _Q2), oracles.answer_sql(fx.ORDERS_SQL, _Q2))
_S2 = wl.SALES_QUERIES["subcube_sales_q2"]
add("scan_sales_q2", lambda spark, sf: baselines.answer_scan(fx.sales_wide(spark, sf), _S2), oracles.answer_sql(fx.SALES_SQL, _S2))


def _explained(spark, sf):
    return wl.orders_cube(spark, sf).explain(_Q2).select("role", "frag", "mask", "cells", "tids", "pages")


add(
    "explain_orders",
    _explained,
    f"""WITH base AS ({fx.ORDERS_SQL}), l AS (
  SELECT 'pin' AS role, 0 AS frag, 5 AS mask, count(*) AS n FROM base WHERE {oracles.where(_Q2)}
  UNION ALL SELECT 'explore', 1, 2, count(*) FROM base GROUP BY omonth UNION ALL SELECT 'explore', 2, 4, count(*) FROM base GROUP BY region)
SELECT role, frag, mask, count(*) AS cells, CAST(sum(n) AS BIGINT) AS tids, CAST(sum(ceil(n / 1024.0)) AS BIGINT) AS pages FROM l GROUP BY 1, 2, 3""",
)

# --------------------------------------------------------------- offline methods

_GROUPS3 = fragments.group_consecutive(fx.ORDERS_DIMS, 3).groups
add("tid_orders", lambda spark, sf: coding.assign_tids(fx.read(spark, sf, "orders").select("o_orderkey"), "o_orderkey"), "SELECT o_orderkey, CAST(o_orderkey + 1 AS BIGINT) AS tid FROM orders")
add(
    "tid_lineitem",
    lambda spark, sf: coding.assign_tids(fx.read(spark, sf, "lineitem").select("l_orderkey", "_metadata")).agg(F.count("*").alias("n"), F.count_distinct("tid").alias("distinct_tids"), F.min("tid").alias("low"), F.max("tid").alias("high")),
    "SELECT count(*) AS n, count(*) AS distinct_tids, 1::BIGINT AS low, count(*) AS high FROM lineitem",
)
add(
    "dict_orders",
    lambda spark, sf: coding.build_dictionary(fx.orders_wide(spark, sf), ("status", "priority", "segment", "nation", "region")),
    f"WITH base AS ({fx.ORDERS_SQL}), l AS (" + " UNION ALL ".join(f"SELECT '{d}' AS dim, {d} AS value FROM base" for d in ("status", "priority", "segment", "nation", "region")) + ") SELECT dim, CAST(dense_rank() OVER (PARTITION BY dim ORDER BY value) AS INTEGER) AS code, value, n FROM (SELECT dim, value, count(*) AS n FROM l GROUP BY 1, 2)",
)


def _encoded(spark, sf):
    wide, dims = fx.orders_wide(spark, sf), ("status", "priority", "oyear")
    coded = coding.encode_joined(wide, dims, coding.build_dictionary(wide, dims))
    return coded.select("tid", *[F.col("codes")[i].alias(f"c{i}") for i in range(3)])


add("encode_joined_orders", _encoded, "WITH base AS (" + fx.ORDERS_SQL + ") SELECT tid, " + ", ".join(f"CAST(dense_rank() OVER (ORDER BY {d}) AS INTEGER) AS c{i}" for i, d in enumerate(("status", "priority", "oyear"))) + " FROM base")


def _postings(spark, sf, make, dims):
    cube = HighDimCube.build(make(spark, sf), dims, width=1)
    t = build.tids(cube.cells)
    value = F.lit(None).cast("string")
    for f, d in enumerate(dims):
        value = F.when(F.col("frag") == f, cube.value_of(d, F.col("codes")[0]).cast("string")).otherwise(value)
    name = F.element_at(F.array(*map(F.lit, dims)), F.col("frag") + 1)
    return t.select(name.alias("dim"), value.alias("value"), "tid")


def _postings_sql(base: str, dims) -> str:
    return f"WITH base AS ({base}) " + " UNION ALL ".join(f"SELECT '{d}' AS dim, CAST({d} AS VARCHAR) AS value, tid FROM base" for d in dims)


add("inv_orders", lambda spark, sf: _postings(spark, sf, fx.orders_wide, fx.ORDERS_DIMS), _postings_sql(fx.ORDERS_SQL, fx.ORDERS_DIMS))
add("inv_events", lambda spark, sf: _postings(spark, sf, fx.events_dims, fx.EVENTS_DIMS), _postings_sql(fx.EVENTS_SQL, fx.EVENTS_DIMS))

for _route in ("block", "expand", "intersect"):
    add(
        f"frag_orders_{_route}",
        lambda spark, sf, r=_route: wl.cells_by_value(HighDimCube.build(fx.orders_wide(spark, sf), fx.ORDERS_DIMS, route=r)),
        oracles.fragments_sql(fx.ORDERS_SQL, _GROUPS3),
    )
add("frag_events_expand", lambda spark, sf: wl.cells_by_value(HighDimCube.build(fx.events_dims(spark, sf), fx.EVENTS_DIMS, route="expand")), oracles.fragments_sql(fx.EVENTS_SQL, fragments.group_consecutive(fx.EVENTS_DIMS, 3).groups))
add(
    "iceberg_frag_orders",
    lambda spark, sf: wl.cells_by_value(HighDimCube.build(fx.orders_wide(spark, sf), fx.ORDERS_DIMS, min_support=50)),
    f"SELECT * FROM ({oracles.fragments_sql(fx.ORDERS_SQL, _GROUPS3)}) WHERE n >= 50",
)


def _cellstats(spark, sf):
    cube = wl.orders_cube(spark, sf)
    own = build.cell_measures(cube.cells.where("frag = 0"), cube.measures, [F.count("*").alias("n"), F.sum("cents").alias("sum_cents")])
    value = lambda i, d: cube.value_of(d, F.try_element_at("codes", F.lit(i + 1))).cast("string")
    text = F.lit(None).cast("string")
    for m in range(1, 8):
        text = F.when(F.col("mask") == m, F.concat_ws("|", *[value(i, d) for i, d in enumerate(cube.layout.plan.dims_of(0, m))])).otherwise(text)
    return own.select("mask", text.alias("cell"), "n", "sum_cents")


add(
    "cellstats_orders",
    _cellstats,
    f"WITH base AS ({fx.ORDERS_SQL}) " + " UNION ALL ".join(f"SELECT {m} AS mask, concat_ws('|', {', '.join(g)}) AS cell, count(*) AS n, CAST(sum(cents) AS BIGINT) AS sum_cents FROM base GROUP BY {', '.join(g)}" for m in range(1, 8) for g in [[d for i, d in enumerate(_GROUPS3[0]) if m >> i & 1]]),
)
add("measure_array_orders", lambda spark, sf: measures.build_measures(fx.orders_wide(spark, sf), ["cents"]), f"SELECT tid, 1 + (tid - 1) // 32768 AS block, cents FROM ({fx.ORDERS_SQL})")


def _tidset(spark, sf, wide, dims, support=1, order="bfs"):
    cube = HighDimCube.build(wide, dims, width=1)
    cells = cubing.tidset_cube(cube.coded, dims, cube.layout.capacity, support, order)
    return cubing.spread(cells, dims, cube.value_of).select("mask", *dims, "n")


_D4 = ("status", "priority", "oyear", "oquarter")
_S5 = ("returnflag", "linestatus", "linenumber", "discount_pct", "tax_pct")
add("tidcube_orders4", lambda spark, sf: _tidset(spark, sf, fx.orders_wide(spark, sf), _D4), oracles.cube_sql(fx.ORDERS_SQL, _D4))
add("tidcube_orders4_dfs", lambda spark, sf: _tidset(spark, sf, fx.orders_wide(spark, sf), _D4, 1, "dfs"), oracles.cube_sql(fx.ORDERS_SQL, _D4))
add("tidcube_sales5", lambda spark, sf: _tidset(spark, sf, fx.sales_wide(spark, sf), _S5), oracles.cube_sql(fx.SALES_SQL, _S5))
add("iceberg_tidcube_sales5", lambda spark, sf: _tidset(spark, sf, fx.sales_wide(spark, sf), _S5, 5), oracles.cube_sql(fx.SALES_SQL, _S5, "count(*) >= 5"))

add("iceberg_tidcube_sales5_dfs", lambda spark, sf: _tidset(spark, sf, fx.sales_wide(spark, sf), _S5, 5, "dfs"), oracles.cube_sql(fx.SALES_SQL, _S5, "count(*) >= 5"))


def _tree(spark, sf, wide, dims, support=1):
    cube = HighDimCube.build(wide, dims, width=1)
    return cubing.spread(cubing.tree_cube(cube.coded, len(dims), support), dims, cube.value_of).select("mask", *dims, "n")


add("tree_cube_orders4", lambda spark, sf: _tree(spark, sf, fx.orders_wide(spark, sf), _D4), oracles.cube_sql(fx.ORDERS_SQL, _D4))
add("iceberg_tree_cube_sales5", lambda spark, sf: _tree(spark, sf, fx.sales_wide(spark, sf), _S5, 5), oracles.cube_sql(fx.SALES_SQL, _S5, "count(*) >= 5"))

# --------------------------------------------------------------------- batches


def _values_sql(config: str, explored: int) -> str:
    dims, skew, _ = wl.SYNTH[config]
    return oracles.batch_sql(fx.synth_sql("orders", fx.synth_dims(dims), 10, skew), wl.synth_queries(config, explored), explored)


for _config in wl.SYNTH:
    for _q, _name in ((0, "point"), (2, "sub2"), (4, "sub4")):
        add(f"batch_{_name}_{_config}", lambda spark, sf, c=_config, q=_q: wl.batch(spark, sf, c, q), _values_sql(_config, _q))

for _config in wl.SYNTH:
    for _q, _name in ((0, "point"), (2, "sub2"), (4, "sub4")):
        _dims = fx.synth_dims(wl.SYNTH[_config][0])
        add(
            f"batch_{_name}_{_config}_thousand",
            lambda spark, sf, c=_config, q=_q: wl.batch(spark, sf, c, q, n=1000),
            oracles.many_sql(fx.synth_sql("orders", _dims, 10, wl.SYNTH[_config][1]), _dims, wl.synth_queries(_config, _q, 1000), _q),
        )

_BATCH = {1: CubeQuery({"status": "F", "oyear": 1997}), 2: CubeQuery({"segment": "BUILDING"}), 3: CubeQuery({"region": "ASIA", "omonth": 5})}
add("batch_point_orders", lambda spark, sf: wl.orders_cube(spark, sf).answer_batch(_BATCH).select("qid", "n"), f"WITH base AS ({fx.ORDERS_SQL}) " + " UNION ALL ".join(f"SELECT {i} AS qid, count(*) AS n FROM base WHERE {oracles.where(q)} HAVING count(*) > 0" for i, q in _BATCH.items()))
add(
    "answer_rows_synth",
    lambda spark, sf: wl.batch(spark, sf, "synth10", 2).groupBy("qid").agg(F.count("*").alias("cells")),
    f"SELECT qid, count(*) AS cells FROM ({_values_sql('synth10', 2)}) GROUP BY qid",
)

_UNLIKE = {1: CubeQuery({"status": "F", "oyear": 1997}), 2: CubeQuery({"segment": "BUILDING"}, (), ("sum(cents)",)), 3: CubeQuery({"region": "ASIA"}, (), ("max(cents)", "count"))}
add(
    "batch_unlike_measures_orders",
    lambda spark, sf: wl.orders_cube(spark, sf).answer_batch(_UNLIKE).select("qid", "n", "sum_cents", "max_cents"),
    f"WITH base AS ({fx.ORDERS_SQL}) "
    + " UNION ALL ".join(f"SELECT {i} AS qid, count(*) AS n, CAST(sum(cents) AS BIGINT) AS sum_cents, max(cents) AS max_cents FROM base WHERE {oracles.where(q)} HAVING count(*) > 0" for i, q in _UNLIKE.items()),
)

_PRICE = CubeQuery({"status": "F"}, ("priority",)).between("price", 1000.5, 50000.25)


def _range_price(spark, sf):
    o = fx.read(spark, sf, "orders")
    wide = o.select((F.col("o_orderkey") + 1).cast("long").alias("tid"), F.col("o_orderstatus").alias("status"), F.col("o_orderpriority").alias("priority"), F.col("o_totalprice").cast("double").alias("price"))
    return HighDimCube.build(wide, ("status", "priority", "price"), width=2).answer(_PRICE)


add("range_pin_price", _range_price, oracles.answer_sql("SELECT o_orderstatus AS status, o_orderpriority AS priority, CAST(o_totalprice AS DOUBLE) AS price FROM orders", _PRICE))

# ------------------------------------------------------------------- baselines

_O3 = ("status", "segment", "price_bin")
add("full_cube_sales5", lambda spark, sf: baselines.full_cube(fx.sales_wide(spark, sf), _S5), oracles.cube_sql(fx.SALES_SQL, _S5))
add("iceberg_cube_sales5", lambda spark, sf: baselines.iceberg_cube(fx.sales_wide(spark, sf), _S5, 5), oracles.cube_sql(fx.SALES_SQL, _S5, "count(*) >= 5"))


def _thin_sql(base: str, dims, k: int) -> str:
    sets = [s for i in range(1, k + 1) for s in combinations(dims, i)]
    return f"WITH base AS ({base}) SELECT {oracles.mask(dims)}, {', '.join(dims)}, count(*) AS n FROM base GROUP BY GROUPING SETS ({', '.join('(' + ', '.join(s) + ')' for s in sets)})"


for _k in (1, 2, 3):
    add(f"thin_cube_orders_k{_k}", lambda spark, sf, k=_k: baselines.thin_cube(fx.orders_wide(spark, sf), fx.ORDERS_DIMS, k), _thin_sql(fx.ORDERS_SQL, fx.ORDERS_DIMS, _k))
for _k in (2, 3):
    add(f"thin_cube_sales_k{_k}", lambda spark, sf, k=_k: baselines.thin_cube(fx.sales_wide(spark, sf), fx.SALES_DIMS[:6], k), _thin_sql(fx.SALES_SQL, fx.SALES_DIMS[:6], _k))

_QUOT = ("oquarter", "omonth", "region")
_lone = " AND ".join(f"(GROUPING({d}) = 0 OR min(x_{d}) <> max(x_{d}))" for d in _QUOT)
add(
    "quotient_classes_orders3",
    lambda spark, sf: baselines.quotient_cube(fx.orders_wide(spark, sf), _QUOT),
    f"WITH base AS (SELECT *, {', '.join(f'{d} AS x_{d}' for d in _QUOT)} FROM ({fx.ORDERS_SQL})) SELECT {oracles.mask(_QUOT)}, {', '.join(_QUOT)}, count(*) AS n FROM base GROUP BY CUBE ({', '.join(_QUOT)}) HAVING {_lone}",
)
_COND = ("nation", "price_bin", "omonth")
add(
    "condensed_sizes_orders3",
    lambda spark, sf: baselines.condensed_sizes(fx.orders_wide(spark, sf), _COND),
    f"""WITH base AS ({fx.ORDERS_SQL}), c AS (SELECT count(*) AS n, min(tid) AS tid FROM base GROUP BY CUBE ({', '.join(_COND)}))
SELECT count(*) AS cells, count(*) FILTER (n > 1) AS shared_cells, count(*) FILTER (n = 1) AS single_cells, count(DISTINCT tid) FILTER (n = 1) AS base_tuples,
 count(*) FILTER (n > 1) + count(DISTINCT tid) FILTER (n = 1) AS condensed FROM c""",
)
add("condensed_cube_orders3", lambda spark, sf: baselines.condensed_cells(baselines.condensed_cube(fx.orders_wide(spark, sf), _COND), _COND), oracles.cube_sql(fx.ORDERS_SQL, _COND))


def _partial(spark, sf):
    wide = fx.sales_wide(spark, sf)
    return baselines.partial_answers(baselines.partial_cube(wide, _S5, 5), baselines.cuboid_sizes(wide, _S5), _S5)


add("partial_cube_sales5", _partial, oracles.cube_sql(fx.SALES_SQL, _S5))
add("approx_cube_orders3", lambda spark, sf: baselines.approx_cube(fx.orders_wide(spark, sf), _O3, 0.2))


def _materialised(spark, sf):
    cuboid = baselines.materialise_cuboid(fx.orders_wide(spark, sf), [*_Q2.pins, *_Q2.explore])
    return baselines.materialised_answer(cuboid, _Q2)


add("materialised_orders", _materialised, oracles.answer_sql(fx.ORDERS_SQL, _Q2))


def _engines(spark, sf):
    wide = fx.orders_wide(spark, sf)
    cube = HighDimCube.build(wide, _O3, width=1)
    decode = lambda cells: cubing.spread(cells, _O3, cube.value_of).select("mask", *_O3, "n")
    made = {
        "builtin": cubing.builtin_cube(wide, _O3),
        "multiway": cubing.multiway_cube(wide, _O3),
        "tidset": decode(cubing.tidset_cube(cube.coded, _O3, cube.layout.capacity)),
        "bottomup": decode(cubing.bottom_up_cube(cube.coded, 3)),
    }
    return wl.stack([df.select(F.lit(k).alias("engine"), F.col("mask").cast("int").alias("mask"), *_O3, F.col("n").cast("long").alias("n")) for k, df in made.items()])


add("cube_engines_orders3", _engines, f"SELECT engine, c.* FROM ({oracles.cube_sql(fx.ORDERS_SQL, _O3)}) c, (VALUES ('builtin'), ('multiway'), ('tidset'), ('bottomup')) e(engine)")

# ------------------------------------------------------------ costs and workloads

add("lemma1_orders", lambda spark, sf: build.storage(HighDimCube.build(fx.orders_wide(spark, sf), fx.ORDERS_DIMS, width=1).cells).agg(F.sum("units").alias("units")), "SELECT 10 * count(*) AS units FROM orders")


def _sizes(cubes) -> DataFrame:
    return wl.stack([wl.plan_sizes(c).select(F.lit(k).alias("width"), "cuboids", "units", "cells") for k, c in cubes.items()])


def _sizes_sql(base: str, dims, widths) -> str:
    rows = []
    for w in widths:
        groups = fragments.group_consecutive(dims, w).groups
        count = " + ".join(f"count(DISTINCT ({', '.join(d for i, d in enumerate(g) if m >> i & 1)}))" for g in groups for m in range(1, 1 << len(g)))
        rows.append(f"SELECT {w} AS width, {sum(2 ** len(g) - 1 for g in groups)}::BIGINT AS cuboids, count(*) * {sum(2 ** len(g) - 1 for g in groups)} AS units, {count} AS cells FROM base")
    return f"WITH base AS MATERIALIZED ({base}) " + " UNION ALL ".join(rows)


add("lemma2_orders", lambda spark, sf: _sizes({w: wl.orders_cube(spark, sf, w) for w in (1, 2, 3, 4)}), _sizes_sql(fx.ORDERS_SQL, fx.ORDERS_DIMS, (1, 2, 3, 4)))
add("plan_sizes", lambda spark, sf: _sizes({3: wl.orders_cube(spark, sf, 3)}), _sizes_sql(fx.ORDERS_SQL, fx.ORDERS_DIMS, (3,)))


def _emb_sizes(spark, sf, shapes):
    out = []
    for n, w in shapes:
        dims = [f"d{i}" for i in range(n)]
        cube = HighDimCube.build(fx.emb_bins(spark, sf, n), dims, width=w)
        out.append(build.storage(cube.cells).agg(F.sum("units").alias("units"), F.count("*").alias("cuboids")).select(F.lit(n).alias("dims"), F.lit(w).alias("width"), "cuboids", "units"))
    return wl.stack(out)


def _emb_sizes_sql(shapes) -> str:
    parts = []
    for n, w in shapes:
        cuboids = costs.cuboid_count("fragments", n, w)
        parts.append(f"SELECT {n} AS dims, {w} AS width, {cuboids}::BIGINT AS cuboids, count(*) * {cuboids} AS units FROM embeddings")
    return " UNION ALL ".join(parts)


for _name, _shapes in (("lemma2_emb60", [(60, 3)]), ("storage_vs_d_emb", [(20, 3), (40, 3), (60, 3)]), ("storage_vs_f_emb", [(50, 1), (50, 2), (50, 3), (50, 4)])):
    add(_name, lambda spark, sf, s=_shapes: _emb_sizes(spark, sf, s), _emb_sizes_sql(_shapes))


def _synth_sizes(spark, sf, shapes):
    out = []
    for d, c, s, w in shapes:
        cube = HighDimCube.from_codes(fx.synth_orders(spark, sf, d, c, s), fx.synth_dims(d), [c] * d, width=w)
        out.append(build.storage(cube.cells).agg(F.sum("units").alias("units"), F.count("*").alias("cuboids")).select(F.lit(d).alias("dims"), F.lit(w).alias("width"), "cuboids", "units"))
    return wl.stack(out)


def _synth_sizes_sql(shapes) -> str:
    return " UNION ALL ".join(f"SELECT {d} AS dims, {w} AS width, {costs.cuboid_count('fragments', d, w)}::BIGINT AS cuboids, count(*) * {costs.cuboid_count('fragments', d, w)} AS units FROM orders" for d, _, _, w in shapes)


_VS_D = [(d, 50, 0, 3) for d in (20, 40, 80)] + [(d, 100, 2, 2) for d in (20, 40, 80)]
_VS_F = [(50, 50, 0, w) for w in (1, 2, 3)] + [(100, 25, 2, w) for w in (1, 2, 3)]
add("storage_vs_d_synth", lambda spark, sf: _synth_sizes(spark, sf, _VS_D), _synth_sizes_sql(_VS_D))
add("storage_vs_f_synth", lambda spark, sf: _synth_sizes(spark, sf, _VS_F), _synth_sizes_sql(_VS_F))


def _wide_short(spark, sf):
    base = [f"d{i}" for i in range(64)]
    wide = fx.sign_dims(fx.emb_bins(spark, sf), base, 936)
    dims = [c for c in wide.columns if c not in ("tid", "label")]
    cube = HighDimCube.build(wide, dims, width=2)
    return cube.answer(CubeQuery({"d0_d1": 1}, ("d0", "d63", "d2_d3")))


_pairs = fx.emb_sql(["d0", "d1", "d2", "d3", "d63"])
add("wide_short_emb", _wide_short, oracles.answer_sql(f"SELECT *, CAST(d0 > d1 AS INTEGER) AS d0_d1, CAST(d2 > d3 AS INTEGER) AS d2_d3 FROM ({_pairs})", CubeQuery({"d0_d1": 1}, ("d0", "d63", "d2_d3"))))

for _k in range(3, 8):
    _dims = fx.GROWTH_DIMS[:_k]
    _by_cube = f"WITH base AS ({fx.SALES_SQL}), c AS (SELECT count(*) AS n FROM base GROUP BY CUBE ({', '.join(_dims)})) SELECT count(*) AS cells FROM c WHERE n >= "
    add(f"growth_sales_k{_k}", lambda spark, sf, d=_dims: baselines.cube_cells(fx.sales_wide(spark, sf), d).select("cells"), _by_cube + "1")
    add(f"growth_iceberg_k{_k}", lambda spark, sf, d=_dims: baselines.cube_cells(fx.sales_wide(spark, sf), d, 5).select(F.col("iceberg_cells").alias("cells")), _by_cube + "5")


def _growth_quotient(spark, sf):
    return baselines.quotient_growth(fx.sales_wide(spark, sf), fx.GROWTH_DIMS, (3, 4, 5))


def _growth_quotient_sql() -> str:
    parts = []
    for k in (3, 4, 5):
        d = fx.GROWTH_DIMS[:k]
        lone = " AND ".join(f"(GROUPING({x}) = 0 OR min(x_{x}) <> max(x_{x}))" for x in d)
        parts.append(f"SELECT {k} AS dims, count(*) AS classes FROM (SELECT count(*) AS n FROM (SELECT *, {', '.join(f'{x} AS x_{x}' for x in d)} FROM base) GROUP BY CUBE ({', '.join(d)}) HAVING {lone})")
    return f"WITH base AS MATERIALIZED ({fx.SALES_SQL}) " + " UNION ALL ".join(parts)


add("growth_quotient_sales", _growth_quotient, _growth_quotient_sql())


def _growth_synth(spark, sf):
    return baselines.packed_growth(fx.synth_lineitem_counts(spark, sf, 7, 100, 2), 7, (100).bit_length(), (3, 5, 7), 5)


add(
    "growth_synth_lineitem",
    _growth_synth,
    f"WITH base AS MATERIALIZED ({fx.synth_sql('lineitem', fx.synth_dims(7), 100, 2)}) "
    + " UNION ALL ".join(f"SELECT {k} AS dims, count(*) AS cells, count(*) FILTER (n >= 5) AS iceberg_cells FROM (SELECT count(*) AS n FROM base GROUP BY CUBE ({', '.join(fx.synth_dims(k))}))" for k in (3, 5, 7)),
)

# ------------------------------------------------------------------- page costs


def _io_sql(base: str, queries: dict, groups) -> str:
    """pin, explore and packed pages by brute force."""
    parts = []
    for qid, q in queries.items():
        one, two, packed = [], [], []
        for g in groups:
            pins = {d: v for d, v in q.pins.items() if d in g}
            ask = [d for d in g if d in q.explore]
            if pins:
                one.append(f"(SELECT CAST(ceil(count(*) / 1024.0) AS BIGINT) FROM base WHERE {oracles.where(CubeQuery(pins))})")
            if ask:
                two.append(f"(SELECT CAST(sum(ceil(n / 1024.0)) AS BIGINT) FROM (SELECT count(*) AS n FROM base GROUP BY {', '.join(ask)}))")
                packed.append("(SELECT CAST(ceil(count(*) / 1024.0) AS BIGINT) FROM base)")
        a, b, c = (" + ".join(x) or "0" for x in (one, two, packed))
        parts.append(f"SELECT {qid} AS qid, CAST({a} AS BIGINT) AS pin_pages, CAST({b} AS BIGINT) AS explore_pages, CAST({a} + {b} AS BIGINT) AS pages, CAST({a} + {c} AS BIGINT) AS packed_pages")
    return f"WITH base AS MATERIALIZED ({base}) " + " UNION ALL ".join(parts)


for _w in (1, 2, 3, 4):
    for _config, _qs in (("synth10", (0, 4)), ("synth20", (0, 4))):
        for _q in _qs:
            _dims, _skew, _ = wl.SYNTH[_config]
            _queries = wl.synth_queries(_config, _q, 20)
            add(
                f"io_{'point' if not _q else 'sub4'}_{_config}_f{_w}",
                lambda spark, sf, d=_dims, s=_skew, w=_w, qs=_queries: costs.io_batch(wl.synth_cube(spark, sf, d, 10, s, w), qs),
                _io_sql(fx.synth_sql("orders", fx.synth_dims(_dims), 10, _skew), _queries, fragments.group_consecutive(fx.synth_dims(_dims), _w).groups),
            )
for _w in (1, 2, 3, 4):
    for _config, (_n_dims, _skew, _) in wl.SYNTH.items():
        for _q in (0, 4):
            _dims, _queries = fx.synth_dims(_n_dims), wl.synth_queries(_config, _q, 1000)
            add(
                f"io_{'point' if not _q else 'sub4'}_{_config}_f{_w}_thousand",
                lambda spark, sf, d=_n_dims, s=_skew, w=_w, qs=_queries: costs.io_batch(wl.synth_cube(spark, sf, d, 10, s, w), qs),
                oracles.many_pages_sql(fx.synth_sql("orders", _dims, 10, _skew), _queries, fragments.group_consecutive(_dims, _w).groups),
            )
for _name, _qs in (("io_point_orders", {1: wl.ORDERS_QUERIES["point_orders_3"]}), ("io_subcube_orders", {1: _Q2, 4: _Q4})):
    add(_name, lambda spark, sf, qs=_qs: costs.io_batch(wl.orders_cube(spark, sf), qs), _io_sql(fx.ORDERS_SQL, _qs, _GROUPS3))


def _io_full(spark, sf):
    rows = baselines.materialise_cuboid(fx.orders_wide(spark, sf), [*_Q4.pins, *_Q4.explore]).agg(F.count("*").alias("rows"))
    return rows.withColumn("pages", F.ceil(F.col("rows") * (len(_Q4.pins) + len(_Q4.explore) + 1) * 4 / 4096))


_rel = ", ".join([*_Q4.pins, *_Q4.explore])
add("io_fullcube_orders", _io_full, f"SELECT count(*) AS rows, CAST(ceil(count(*) * 8 * 4 / 4096.0) AS BIGINT) AS pages FROM (SELECT DISTINCT {_rel} FROM ({fx.ORDERS_SQL}))")


def _io_compare(spark, sf):
    """Pages of fragments by width against the full cube's cuboid, for the first five 4-D subcube queries."""
    qs = dict(list(wl.synth_queries("synth10", 4).items())[:5])
    parts = [costs.io_batch(wl.synth_cube(spark, sf, 10, 10, 0, w), qs).select("qid", F.lit(f"width {w}").alias("scheme"), F.col("packed_pages").alias("pages")) for w in (1, 2, 3)]
    coded = fx.synth_orders(spark, sf, 10, 10, 0)
    for q, c in qs.items():
        cols = [F.col("codes")[int(d[1:])] for d in [*c.pins, *c.explore]]
        rows = coded.select(*[x.alias(f"c{i}") for i, x in enumerate(cols)]).distinct().agg(F.ceil(F.count("*") * (len(cols) + 1) * 4 / 4096).alias("pages"))
        parts.append(rows.select(F.lit(q).alias("qid"), F.lit("full cube").alias("scheme"), "pages"))
    return wl.stack(parts)


def _io_compare_sql() -> str:
    qs = dict(list(wl.synth_queries("synth10", 4).items())[:5])
    dims = fx.synth_dims(10)
    base = fx.synth_sql("orders", dims, 10, 0)
    parts = [f"SELECT qid, 'width {w}' AS scheme, packed_pages AS pages FROM ({_io_sql('SELECT * FROM b', qs, fragments.group_consecutive(dims, w).groups)})" for w in (1, 2, 3)]
    parts += [f"SELECT {q} AS qid, 'full cube' AS scheme, CAST(ceil(count(*) * {len(c.pins) + len(c.explore) + 1} * 4 / 4096.0) AS BIGINT) AS pages FROM (SELECT DISTINCT {', '.join([*c.pins, *c.explore])} FROM b)" for q, c in qs.items()]
    return f"WITH b AS MATERIALIZED ({base}) " + " UNION ALL ".join(parts)


add("io_compare_synth10", _io_compare, _io_compare_sql())

# --------------------------------------------------------------------- grouping


def _log(spark) -> DataFrame:
    # Two planted sets that queries name together.
    rows = [(q, d) for q in range(20) for d in (("status", "nation", "price_bin") if q % 2 else ("omonth", "segment"))] + [(100, "oyear"), (100, "status")]
    return spark.createDataFrame(rows, "qid int, dim string")


def _event_log(spark, sf) -> DataFrame:
    """The table of events as a log: what a user asks for on one day is a query, an event's type a dimension that it names."""
    return fx.read(spark, sf, "events").dropna(subset=["user_id", "ts", "event_type"]).select(F.struct("user_id", F.to_date("ts").alias("day")).alias("qid"), F.col("event_type").alias("dim"))


add(
    "cooccur_pairs",
    lambda spark, sf: fragments.cooccurrence(_event_log(spark, sf)),
    "WITH l AS (SELECT DISTINCT user_id, CAST(ts AS DATE) AS day, event_type AS dim FROM events) SELECT a.dim AS d1, b.dim AS d2, count(*) AS n FROM l a JOIN l b ON a.user_id = b.user_id AND a.day = b.day AND a.dim < b.dim GROUP BY 1, 2",
)


def _grouped(spark, sf, way):
    wide = fx.orders_wide(spark, sf)
    log = _log(spark)
    sizes = {d: c for d, c in zip(fx.ORDERS_DIMS, (3, 5, 7, 4, 12, 7, 5, 25, 5, 10), strict=True)}
    plan = {
        "workload": lambda: fragments.group_by_workload(fx.ORDERS_DIMS, log, 3),
        "overlap": lambda: fragments.group_overlapping(fx.ORDERS_DIMS, log, 3, 2),
        "explicit": lambda: fragments.group_explicit([fx.ORDERS_DIMS[:5], fx.ORDERS_DIMS[5:8], fx.ORDERS_DIMS[8:]]),
        "cardinality": lambda: fragments.group_by_cardinality(sizes, 3),
        "single": lambda: fragments.group_consecutive(fx.ORDERS_DIMS, 1),
    }[way]()
    return HighDimCube.build(wide, fx.ORDERS_DIMS, ["cents"], plan).answer(_Q2)


for _way in ("workload", "overlap", "explicit", "cardinality", "single"):
    add(f"grouping_{_way}_orders", lambda spark, sf, w=_way: _grouped(spark, sf, w), oracles.answer_sql(fx.ORDERS_SQL, _Q2))

# ------------------------------------------------------------------ maintenance

_Q2S = CubeQuery(_Q2.pins, _Q2.explore, ("count", "sum(cents)"))


def _inserted(spark, sf):
    wide = fx.orders_wide(spark, sf)
    cube = HighDimCube.build(wide.where("(tid - 1) % 10 < 8"), fx.ORDERS_DIMS, ["cents"])
    return cube.insert(wide.where("(tid - 1) % 10 >= 8")).answer(_Q2S)


def _deleted(spark, sf):
    wide = fx.orders_wide(spark, sf)
    return wl.orders_cube(spark, sf).delete(wide.where("(tid - 1) % 7 = 0").select("tid")).answer(_Q2S)


def _compacted(spark, sf):
    wide = fx.orders_wide(spark, sf)
    cube = HighDimCube.build(wide.where("(tid - 1) % 10 < 8"), fx.ORDERS_DIMS, ["cents"]).insert(wide.where("(tid - 1) % 10 >= 8"))
    cube = cube.delete(wide.where("(tid - 1) % 7 = 0").select("tid")).compact()
    return wl.cells_by_value(cube)


add("insert_equals_rebuild", _inserted, oracles.answer_sql(fx.ORDERS_SQL, _Q2S))
add("delete_equals_rebuild", _deleted, oracles.answer_sql(fx.ORDERS_SQL, _Q2S, "(tid - 1) % 7 <> 0"))
add("compact_equals_rebuild", _compacted, oracles.fragments_sql(f"SELECT * FROM ({fx.ORDERS_SQL}) WHERE (tid - 1) % 7 <> 0", _GROUPS3))
_NINE = fx.ORDERS_DIMS[:9]
_PB = CubeQuery({"status": "F", "oyear": 1997}, ("price_bin", "region"))
add("add_dim", lambda spark, sf: wl.orders_cube(spark, sf, 3, _NINE).add_dimensions(fx.orders_wide(spark, sf), ("price_bin",)).answer(_PB), oracles.answer_sql(fx.ORDERS_SQL, _PB))


def _extended(spark, sf):
    wide = fx.orders_wide(spark, sf)
    dims = [d for d in fx.ORDERS_DIMS if d != "odow"]
    cube = wl.orders_cube(spark, sf, 3, tuple(dims)).extend_fragment(0, wide, "odow")
    return cube.answer(CubeQuery({"status": "F", "odow": 3}, ("oyear", "region")))


add("extend_fragment", _extended, oracles.answer_sql(fx.ORDERS_SQL, CubeQuery({"status": "F", "odow": 3}, ("oyear", "region"))))
_SEG = CubeQuery({"segment": "BUILDING"}, ("region", "status"))
add("drop_dim", lambda spark, sf: wl.orders_cube(spark, sf).drop_dimensions(["nation"]).answer(_SEG), oracles.answer_sql(fx.ORDERS_SQL, _SEG))

# -------------------------------------------------------------- representations


def _gaps(spark, sf):
    return relational.win_lag_gap(spark, sf)


add("dgap_orders", _gaps, relational.GAPS_SQL)


def _code_sizes(spark, sf):
    wide = fx.orders_wide(spark, sf)
    long = wide.select("tid", *[F.col(d).cast("string").alias(d) for d in fx.ORDERS_DIMS]).unpivot("tid", list(fx.ORDERS_DIMS), "dim", "value")
    w = relational.W.partitionBy("dim", "value").orderBy("tid")
    gaps = long.select("dim", "value", (F.col("tid") - F.coalesce(F.lag("tid").over(w), F.lit(0))).alias("g"))
    bits = lambda c: F.sum(codecs.code_bits(F.col("g"), c))
    return gaps.groupBy("dim", "value").agg(
        F.count("*").alias("n"), bits("unary").alias("unary"), bits("gamma").alias("gamma"), bits("delta").alias("delta"), (F.count("*") * F.length(F.bin(F.max("g")))).alias("binary"), (F.count("*") * 32).alias("raw")
    )


_log2 = lambda x: f"(length(bin({x})) - 1)"
add(
    "codec_sizes_orders",
    _code_sizes,
    f"""WITH l AS ({_postings_sql(fx.ORDERS_SQL, fx.ORDERS_DIMS)}), g AS (SELECT dim, value, tid - coalesce(lag(tid) OVER (PARTITION BY dim, value ORDER BY tid), 0) AS g FROM l)
SELECT dim, value, count(*) AS n, CAST(sum(g) AS BIGINT) AS unary, CAST(sum(2 * {_log2('g')} + 1) AS BIGINT) AS gamma,
 CAST(sum({_log2('g')} + 2 * {_log2(_log2('g') + ' + 1')} + 1) AS BIGINT) AS delta, count(*) * length(bin(max(g))) AS binary, count(*) * 32 AS raw FROM g GROUP BY 1, 2""",
)


def _golomb_sizes(spark, sf):
    wide = fx.orders_wide(spark, sf)
    long = wide.select("tid", *[F.col(d).cast("string").alias(d) for d in fx.ORDERS_DIMS]).unpivot("tid", list(fx.ORDERS_DIMS), "dim", "value")
    lists = long.groupBy("dim", "value").agg(F.count("*").alias("n"), F.max("tid").alias("last"))
    m = F.greatest(F.lit(1), F.round(F.lit(codecs.LN2) * F.col("last") / F.col("n"))).cast("long")
    w = relational.W.partitionBy("dim", "value").orderBy("tid")
    gaps = long.select("dim", "value", (F.col("tid") - F.coalesce(F.lag("tid").over(w), F.lit(0))).alias("g"))
    met = gaps.join(lists.select("dim", "value", m.alias("m")), ["dim", "value"])
    return met.groupBy("dim", "value", "m").agg(F.count("*").alias("n"), F.sum(codecs.golomb_bits(F.col("g"), F.col("m"))).alias("golomb"))


add(
    "codec_golomb_orders",
    _golomb_sizes,
    f"""WITH l AS ({_postings_sql(fx.ORDERS_SQL, fx.ORDERS_DIMS)}), p AS (SELECT dim, value, CAST(greatest(1, round({codecs.LN2!r} * max(tid) / count(*))) AS BIGINT) AS m FROM l GROUP BY 1, 2),
g AS (SELECT dim, value, tid - coalesce(lag(tid) OVER (PARTITION BY dim, value ORDER BY tid), 0) AS g FROM l),
x AS (SELECT dim, value, m, (g - 1) // m AS q, (g - 1) % m AS r, CASE WHEN m = 1 THEN 0 ELSE length(bin(m - 1)) END AS w FROM g JOIN p USING (dim, value))
SELECT dim, value, m, count(*) AS n, CAST(sum(q + 1 + CASE WHEN w = 0 THEN 0 WHEN r < (CAST(1 AS BIGINT) << w) - m THEN w - 1 ELSE w END) AS BIGINT) AS golomb FROM x GROUP BY 1, 2, 3""",
)
add(
    "bitmap_events",
    lambda spark, sf: fx.events_dims(spark, sf).groupBy("event_type", F.bitmap_bucket_number("tid").alias("block")).agg(F.bitmap_count(F.bitmap_construct_agg(F.bitmap_bit_position("tid"))).alias("n")),
    "SELECT event_type, 1 + event_id // 32768 AS block, count(*) AS n FROM events GROUP BY 1, 2",
)


def _bitand(spark, sf):
    e = fx.events_dims(spark, sf)
    block, bit = F.bitmap_bucket_number("tid").alias("block"), F.bitmap_construct_agg(F.bitmap_bit_position("tid"))
    a = e.groupBy("event_type", block).agg(bit.alias("bits"))
    b = e.where("hour BETWEEN 8 AND 11").groupBy("hour", block).agg(bit.alias("bits"))
    pairs = a.select("event_type", "block", F.col("bits").alias("x")).join(b.select("hour", "block", F.col("bits").alias("y")), "block")
    both = pairs.select("event_type", "hour", "block", F.explode(F.array("x", "y")).alias("bits")).groupBy("event_type", "hour", "block").agg(F.bitmap_count(F.bitmap_and_agg("bits")).alias("n"))
    return both.groupBy("event_type", "hour").agg(F.sum("n").alias("n")).where("n > 0")


add("bitand_events", _bitand, "SELECT event_type, CAST(hour(ts) AS INTEGER) AS hour, count(*) AS n FROM events WHERE hour(ts) BETWEEN 8 AND 11 GROUP BY 1, 2")
for _mode in ("array", "bitmap"):
    add(f"subcube_orders_q2_{_mode}", lambda spark, sf, m=_mode: HighDimCube.build(fx.orders_wide(spark, sf), fx.ORDERS_DIMS, mode=m).answer(_Q2), oracles.answer_sql(fx.ORDERS_SQL, _Q2))

_AGAIN = CubeQuery({"status": "F"}, ("segment", "oyear"), ("count", "sum(cents)"))


def _reinsert(spark, sf):
    wide = fx.orders_wide(spark, sf)
    cube = HighDimCube.build(wide, fx.ORDERS_DIMS, ["cents"])
    return cube.delete(wide.where("tid % 3 = 0").select("tid")).insert(wide.where("tid % 6 = 0")).answer(_AGAIN)


add("reinsert_equals_rebuild", _reinsert, oracles.answer_sql(fx.ORDERS_SQL, _AGAIN, "(tid % 3 <> 0 OR tid % 6 = 0)"))


def _stream_new_values(spark, sf):
    """Two batches bring values that the base lacks; the second deletes tuples that the third brings back."""
    wide = fx.orders_wide(spark, sf)
    base = HighDimCube.build(wide.where("segment not in ('BUILDING', 'MACHINERY')"), fx.ORDERS_DIMS, ["cents"])
    store = maintain.StreamedCube(base, f"{_shared_dir(spark)}/stream-{uuid.uuid4().hex}")
    put = lambda where, op: wide.where(where).withColumn("op", F.lit(op))
    store.apply(put("segment = 'BUILDING'", "insert"), 0)
    store.apply(put("segment = 'MACHINERY'", "insert").union(put("segment <> 'MACHINERY' AND tid % 3 = 0", "delete")), 1)
    store.apply(put("segment <> 'MACHINERY' AND tid % 6 = 0", "insert"), 2)
    return store.current().answer(_AGAIN)


add("stream_new_values", _stream_new_values, oracles.answer_sql(fx.ORDERS_SQL, _AGAIN, "(segment = 'MACHINERY' OR tid % 3 <> 0 OR tid % 6 = 0)"))

# ------------------------------------------------------------------------ store


def _shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share; one of our own only where the session names none."""
    return spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir() or tempfile.mkdtemp(prefix="cubeloom-")


def _round_trip(spark, sf):
    path = f"{_shared_dir(spark)}/store-{uuid.uuid4().hex}"
    HighDimCube.build(fx.orders_wide(spark, sf), fx.ORDERS_DIMS, ["cents"]).save(path)
    return wl.cells_by_value(HighDimCube.load(spark, path))


add("sink_roundtrip", _round_trip, oracles.fragments_sql(fx.ORDERS_SQL, _GROUPS3))


def _generator(spark, sf):
    rows = fx.read(spark, sf, "orders").select((F.col("o_orderkey") + 1).cast("long").alias("tid"))
    return generator.over(rows, dims=4, cardinality=10, skew=1).groupBy("s0").agg(F.count("*").alias("n"))


add("generator_source", _generator, f"SELECT s0, count(*) AS n FROM ({fx.synth_sql('orders', ('s0',), 10, 1)}) GROUP BY s0")


def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Pins on two dimensions, the cube of two others."""
    return wl.orders_cube(spark, sf_dir).answer(_Q2)


def queries() -> dict:
    return dict(QUERIES)


def oracle_sql() -> dict[str, str]:
    return dict(ORACLES)
