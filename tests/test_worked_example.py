"""The five-tuple example: lists, cells, queries, averages, storage."""

import pytest

from cubeloom.operators import build, costs
from cubeloom.operators.cube import HighDimCube
from cubeloom.plans.fragments import FragmentPlan
from cubeloom.plans.query import CubeQuery
from cubeloom.sources import fixtures as fx


@pytest.fixture(scope="module")
def toy(spark):
    return HighDimCube.build(fx.toy(spark), fx.TOY_DIMS, ["cnt", "total"], width=3).cache()


def lists(cube, cells=None):
    out = {}
    for r in build.tids(cube.cells if cells is None else cells).collect():
        dims = cube.layout.plan.dims_of(r["frag"], r["mask"])
        cell = tuple(cube.held[d][c - 1] for d, c in zip(dims, r["codes"], strict=True))
        out.setdefault(cell, []).append(r["tid"])
    return {k: sorted(v) for k, v in out.items()}


def rows(df):
    return sorted((tuple(r) for r in df.collect()), key=repr)


def test_one_dimensional_lists(spark):
    cube = HighDimCube.build(fx.toy(spark), fx.TOY_DIMS, width=1)
    assert lists(cube) == {
        ("a1",): [1, 2, 3], ("a2",): [4, 5], ("b1",): [1, 4, 5], ("b2",): [2, 3], ("c1",): [1, 2, 3, 4, 5],
        ("d1",): [1, 3, 4, 5], ("d2",): [2], ("e1",): [1, 2], ("e2",): [3, 4], ("e3",): [5],
    }


@pytest.mark.parametrize("route", ["block", "expand", "intersect"])
def test_fragment_cells(spark, route):
    cube = HighDimCube.build(fx.toy(spark), fx.TOY_DIMS, width=3, route=route)
    got = lists(cube)
    assert got["a1", "b1"] == [1] and got["a1", "b2"] == [2, 3] and got["a2", "b1"] == [4, 5] and ("a2", "b2") not in got
    assert got["d1", "e1"] == [1] and got["d1", "e2"] == [3, 4] and got["d1", "e3"] == [5] and got["d2", "e1"] == [2]
    assert got["a1", "b1", "c1"] == [1] and got["a1", "b2", "c1"] == [2, 3] and got["a2", "b1", "c1"] == [4, 5]
    assert cube.storage_report().agg({"units": "sum"}).first()[0] == 50 == costs.storage_exact(5, (3, 2))


def test_queries(toy):
    assert rows(toy.point(A="a2", B="b1", C="c1", D="d1")) == [(2,)]
    cells = rows(toy.answer(CubeQuery.parse("<a2, b1, ?, *, ?>", fx.TOY_DIMS)).select("C", "E", "n"))
    assert cells == sorted([("c1", "e2", 1), ("c1", "e3", 1), ("c1", None, 2), (None, "e2", 1), (None, "e3", 1), (None, None, 2)], key=repr)
    cells = rows(toy.answer(CubeQuery.parse(["a2", "?", "c1", "*", "?"], fx.TOY_DIMS)).select("B", "E", "n"))
    assert cells == sorted([("b1", "e2", 1), ("b1", "e3", 1), ("b1", None, 2), (None, "e2", 1), (None, "e3", 1), (None, None, 2)], key=repr)
    assert rows(toy.point(A="a2", B="b2")) == []
    assert rows(toy.answer(CubeQuery({"A": "a2", "B": "b2"}), emit_zero=True)) == [(0,)]
    assert rows(toy.point(A="nowhere")) == []
    assert rows(toy.merge_base(CubeQuery({"A": "a2", "B": "b1"}))) == [(4,), (5,)]
    assert rows(toy.local_base(CubeQuery.parse("a2,b1,?,*,?", fx.TOY_DIMS))) == [(4, "c1", "e2"), (5, "c1", "e3")]
    assert rows(toy.answer(CubeQuery())) == [(5,)]


def test_weighted_averages(toy):
    q = CubeQuery({}, ("A", "B"), ("weighted_avg(total,cnt)",))
    got = {(r["A"], r["B"]): r["weighted_avg_total_cnt"] for r in toy.answer(q).collect()}
    assert got["a1", "b1"] == 14 and got["a1", "b2"] == pytest.approx(30 / 11) and got["a2", "b1"] == 10
    assert got[None, None] == pytest.approx(170 / 23)


def test_insert_and_delete_equal_rebuild(spark, toy):
    more = [(6, "a2", "b2", "c2", "d1", "e1", 1, 5)]
    new = spark.createDataFrame(more, fx.toy(spark).schema)
    gone = spark.createDataFrame([(2,)], "tid long")
    kept = toy.insert(new).delete(gone)
    whole = HighDimCube.build(spark.createDataFrame([r for r in [*fx.TOY_ROWS, *more] if r[0] != 2], fx.toy(spark).schema), fx.TOY_DIMS, ["cnt", "total"], width=3)
    for q in (CubeQuery({"A": "a2"}, ("C", "E"), ("count", "sum(total)")), CubeQuery({"D": "d2"}), CubeQuery({}, ("B", "C")), CubeQuery({"B": "b2"})):
        assert rows(kept.answer(q)) == rows(whole.answer(q)), q
        assert rows(kept.compact().answer(q)) == rows(whole.answer(q)), q
    assert lists(kept.compact()) == lists(whole)


def test_dimensions_come_and_go(spark, toy):
    base = HighDimCube.build(fx.toy(spark), "ABD", width=2)
    wide = base.add_dimensions(fx.toy(spark), ["E"]).extend_fragment(0, fx.toy(spark), "C")
    q = CubeQuery({"A": "a2", "B": "b1"}, ("C", "E"))
    assert rows(wide.answer(q)) == rows(toy.answer(q))
    less = toy.drop_dimensions(["B", "D"])
    assert less.layout.plan.groups == (("A", "C"), ("E",))
    q = CubeQuery({"A": "a2"}, ("C", "E"))
    assert rows(less.answer(q)) == rows(toy.answer(q))


def test_overlapping_and_single_fragments(spark, toy):
    q = CubeQuery({"A": "a1", "D": "d1"}, ("B", "E"))
    want = rows(toy.answer(q))
    for groups in ((("A", "B", "C", "D", "E"),), (("A", "D"), ("B", "C", "E"), ("A", "E")), tuple((d,) for d in "ABCDE")):
        cube = HighDimCube.build(fx.toy(spark), fx.TOY_DIMS, plan=FragmentPlan(groups))
        for way in ("inverted", "pruned", "forward", "fused"):
            assert rows(cube.answer(q, way)) == want


def test_bad_templates():
    with pytest.raises(ValueError):
        CubeQuery.parse(["a", "?"], fx.TOY_DIMS)
    with pytest.raises(ValueError):
        CubeQuery({"A": 1}, ("A",))
    with pytest.raises(ValueError):
        FragmentPlan(((),))
