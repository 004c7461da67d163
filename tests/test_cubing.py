"""Cubing families, condensed and partial cubes and Golomb sizes against brute force."""

import random
from collections import Counter
from itertools import combinations

import pytest
from pyspark.sql import functions as F

from cubeloom.functions import codecs
from cubeloom.functions.lists import BLOCK
from cubeloom.operators import baselines, cubing
from cubeloom.operators.answer import fetch
from cubeloom.operators.cube import HighDimCube
from cubeloom.plans.fragments import FragmentPlan
from cubeloom.plans.query import CubeQuery, Range
from cubeloom.sources import fixtures as fx

SIZES = (4, 3, 6)


def tuples(n=400, seed=3):
    """Skewed codes of tuples that lie in four blocks."""
    draw = random.Random(seed)
    return [(1 + draw.randrange(4 * BLOCK), [min(draw.randrange(c + 1), draw.randrange(c + 1)) for c in SIZES]) for _ in range(n)]


def plain(rows, support=1):
    cells = Counter()
    for codes in rows:
        for k in range(len(SIZES) + 1):
            for use in combinations(range(len(SIZES)), k):
                cells[sum(1 << i for i in use), tuple(codes[i] for i in use)] += 1
    return sorted((m, c, n) for (m, c), n in cells.items() if n >= support)


def cells(df):
    return sorted((r["mask"], tuple(r["codes"]), r["n"]) for r in df.select("mask", "codes", "n").collect())


def engines(coded, support):
    dims = ("a", "b", "c")
    for order in ("bfs", "dfs", "block"):
        yield order, cubing.tidset_cube(coded, dims, SIZES, support, order)
    yield "bottom up", cubing.bottom_up_cube(coded, 3, support)
    yield "tree", cubing.tree_cube(coded, 3, support)


@pytest.mark.parametrize("support", [1, 2, 9, 10_000])
def test_families_give_the_same_cells(spark, support):
    made = list(dict(tuples()).items())
    coded = spark.createDataFrame(made, "tid long, codes array<int>")
    for name, df in engines(coded, support):
        assert cells(df) == plain([c for _, c in made], support), name


def test_families_of_an_empty_table(spark):
    coded = spark.createDataFrame([], "tid long, codes array<int>")
    for name, df in engines(coded, 1):
        assert cells(df) == [], name


def test_a_tree_without_starred_values_gives_the_same(spark, monkeypatch):
    monkeypatch.setattr(cubing, "HELD_VALUES", 2)
    made = list(dict(tuples()).items())
    assert cells(cubing.tree_cube(spark.createDataFrame(made, "tid long, codes array<int>"), 3, 9)) == plain([c for _, c in made], 9)


def wide(spark):
    made = [(t, *(None if c == 0 else c for c in codes)) for t, codes in dict(tuples(150, 5)).items()]
    made += [(10**6 + i, 1, 1, 1) for i in range(3)]
    return spark.createDataFrame(made, "tid long, a int, b int, c int")


def key(df, *cols):
    return sorted(map(tuple, df.select(*cols).collect()), key=repr)


def test_a_condensed_cube_answers_as_the_full_one(spark):
    df, dims = wide(spark), ("a", "b", "c")
    stored, full = baselines.condensed_cube(df, dims), baselines.full_cube(df, dims)
    assert key(baselines.condensed_cells(stored, dims), "mask", *dims, "n") == key(full, "mask", *dims, "n")
    assert key(baselines.condensed_cells(stored, dims, 5), "mask", *dims, "n") == key(full.where("mask = 5"), "mask", *dims, "n")
    sizes = baselines.condensed_sizes(df, dims).first()
    assert stored.where("single").count() == sizes["base_tuples"]
    assert stored.count() == sizes["condensed"] < full.count() == sizes["cells"]
    assert baselines.condensed_cube(df.limit(0), dims).where("single").count() == 0


@pytest.mark.parametrize("more", [0, 1, 3, 20])
def test_a_partial_cube_answers_as_the_full_one(spark, more):
    df, dims = wide(spark), ("a", "b", "c")
    views, sizes = baselines.partial_cube(df, dims, more), baselines.cuboid_sizes(df, dims)
    assert len(views) <= more + 1 and 7 in views
    assert key(baselines.partial_answers(views, sizes, dims), "mask", *dims, "n") == key(baselines.full_cube(df, dims), "mask", *dims, "n")


def test_each_choice_saves_most():
    draw = random.Random(2)
    sizes = {0: 1}
    for m in sorted(range(1, 16), key=lambda m: m.bit_count()):
        sizes[m] = max(sizes[p] for p in sizes if p & m == p and p != m) + draw.randrange(50)

    def read(views):
        return sum(min(sizes[v] for v in views if v & m == m) for m in sizes)

    chosen = baselines.choose_cuboids(sizes, 4)
    for k in range(1, len(chosen)):
        assert read(chosen[: k + 1]) == min(read([*chosen[:k], m]) for m in sizes)
    assert len(baselines.choose_cuboids(sizes, 100)) <= 16


def test_golomb_sizes_are_those_of_the_bits(spark):
    lists = [[1, 2, 3, 4], [5, 100, 101, 9000], [7], list(range(3, 900, 7)), [2, 5, 6, 9]]
    rows = []
    for i, ids in enumerate(lists):
        gaps = codecs.to_gaps(ids)
        bits, more = codecs.encode(gaps, "golomb")
        assert codecs.from_gaps(codecs.decode(bits, "golomb", m=more["m"])) == ids
        rows += [(i, g, more["m"], len(bits)) for g in gaps]
    got = spark.createDataFrame(rows, "i int, g long, m long, bits int").groupBy("i", "bits").agg(F.sum(codecs.golomb_bits(F.col("g"), F.col("m"))).alias("sum"))
    assert all(r["bits"] == r["sum"] for r in got.collect())


@pytest.mark.parametrize("plan", [(("a", "b", "c"),), (("a", "b"), ("c",)), (("a", "b"), ("b", "c"))])
def test_fused_plans_answer_as_others(spark, plan):
    cube = HighDimCube.build(wide(spark), ("a", "b", "c"), plan=FragmentPlan(plan))
    queries = {
        1: CubeQuery({"a": 1}, ("b",)),
        2: CubeQuery({"b": [1, 2, None]}, ("a", "c")),
        3: CubeQuery({"a": 1, "c": Range(2, 5)}, ("b",)),
        4: CubeQuery({"a": None, "b": 1}, ("c",)),
        5: CubeQuery({"a": 99}, ("b",)),
        6: CubeQuery({}, ("a", "b")),
        7: CubeQuery({"b": 1}),
    }
    for store in (cube, cube.delete(cube.coded.where("tid % 3 = 0").select("tid"))):
        one, two = (key(store.answer_batch(queries, way), "qid", "mask", "codes", "n") for way in ("inverted", "fused"))
        assert one == two and one
    apart, joint = (cube.plans(queries, fuse) for fuse in (False, True))
    assert not any(p.fused for p in apart.values()) and any(p.fused for p in joint.values())
    tids = lambda plans, q: fetch(cube.cells, {q: plans[q]}).agg(F.sum("n")).first()[0]
    assert tids(joint, 1) < tids(apart, 1)


GROWN = [(i % 3, i % 2 if i % 7 else None, i % 5, (i * i) % 4) for i in range(120)]


def one_expand(df):
    plan = df._jdf.queryExecution().optimizedPlan().toString()
    # Read from below: tuples are brought down to combinations before they are expanded.
    return plan.count("Expand") == 1 and plan.rindex("Aggregate") > plan.index("Expand")


def test_quotient_growth_takes_one_cube_of_combinations(spark):
    df, dims = spark.createDataFrame(GROWN, "a int, b int, c int, d int"), ("a", "b", "c", "d")
    out = baselines.quotient_growth(df, dims, (2, 3, 4))
    assert sorted(map(tuple, out.collect())) == [(k, baselines.quotient_cube(df, dims[:k]).count()) for k in (2, 3, 4)]
    assert one_expand(out) and one_expand(baselines.quotient_cube(df, dims))
    bounds = {(r["mask"], r["a"], r["b"]): r["n"] for r in baselines.quotient_cube(df, dims[:2]).collect()}
    assert bounds[1, 1, None] == 40 and bounds[0, None, None] == 120


def test_cube_growth_takes_one_cube_of_weighted_combinations(spark):
    df, dims = spark.createDataFrame(GROWN, "a int, b int, c int, d int"), ("a", "b", "c", "d")
    wanted = [(k, *baselines.cube_cells(df, dims[:k], 5).first()) for k in (2, 3, 4)]
    weighted = df.groupBy(*dims).agg(F.count("*").alias("w"))
    for out in (baselines.cube_growth(df, dims, (2, 3, 4), 5), baselines.cube_growth(weighted, dims, (2, 3, 4), 5, "w")):
        assert sorted(map(tuple, out.collect())) == wanted and one_expand(out)


def test_synthetic_codes_by_residue(spark, sf):
    lines = fx.synth_lineitem(spark, sf, 2, 100, 2).groupBy("codes").agg(F.count("*").alias("n"))
    by_residue = fx.synth_lineitem_counts(spark, sf, 2, 100, 2).groupBy("codes").agg(F.sum("n").alias("n"))
    assert sorted(map(tuple, lines.collect())) == sorted(map(tuple, by_residue.collect()))


def test_packed_growth_is_that_of_the_cube(spark, monkeypatch):
    df, dims = spark.createDataFrame(GROWN, "a int, b int, c int, d int"), ("a", "b", "c", "d")
    codes = F.array(*[F.coalesce(F.col(x) + 1, F.lit(0)) for x in dims])
    wanted = [(k, *baselines.cube_cells(df, dims[:k], 5).first()) for k in (2, 3, 4)]
    for rows in (cubing.PACKED_ROWS, 7):  # a task that makes one cube, or several whose cells meet
        monkeypatch.setattr(cubing, "PACKED_ROWS", rows)
        counted = df.select(codes.alias("codes"), F.lit(1).cast("long").alias("n"))
        out = baselines.packed_growth(counted, 4, 3, (2, 3, 4), 5)
        assert sorted(map(tuple, out.collect())) == wanted and "Expand" not in out._jdf.queryExecution().optimizedPlan().toString()
        assert sorted(map(tuple, baselines.packed_growth(counted.limit(0), 4, 3, (2, 4), 5).collect())) == [(2, 1, 0), (4, 1, 0)]
    with pytest.raises(ValueError):
        cubing.pack_codes(F.col("codes"), 8, 7)


def test_lines_without_numbers_and_of_no_table(spark, tmp_path):
    import __spark_entry__
    import duckdb

    cols = "l_orderkey long, l_partkey long, l_suppkey long, l_linenumber int"
    for name, lines in (("some", [(i % 37, i * i % 11, None if i % 13 == 5 else i % 3, i % 4) for i in range(400)]), ("none", [])):
        path = f"{tmp_path}/{name}/lineitem.parquet"
        spark.createDataFrame(lines, cols).repartition(3).write.parquet(path)
        sql = __spark_entry__.oracle_sql()["growth_synth_lineitem"].replace("FROM lineitem", f"FROM read_parquet('{path}/*.parquet')")
        got = __spark_entry__.queries()["growth_synth_lineitem"](spark, f"{tmp_path}/{name}")
        assert sorted(map(tuple, got.collect())) == sorted(duckdb.sql(sql).fetchall())


def test_lines_are_tallied_before_they_are_dealt(spark, sf):
    plan = fx.synth_lineitem_counts(spark, sf, 2, 100, 2)._jdf.queryExecution().executedPlan().toString()
    assert plan.count("MapInArrow") == 2 and "HashAggregate" not in plan
