"""Cubing of a table or a local base by several engines; all give the same cells.

Result: mask, the dimensions (null where not grouped) and n, or other aggregates
where an engine takes them.
"""

from __future__ import annotations

from functools import reduce
from itertools import combinations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.lists import BLOCK, block_of, unpack
from ..plans.fragments import FragmentPlan
from .build import Layout, build_cells, intersect_pairs, invert
from .coding import HELD_VALUES

CELL_COUNTS = "mask int, codes array<int>, n long"
#: Stands in a tree for all values of a dimension that are too rare.
STAR = -1


def mask_of(dims) -> Column:
    """Which dimensions a row of cube, rollup or grouping sets groups; bit i is the i-th."""
    total = F.lit(0)
    for i, d in enumerate(dims):
        total = total + F.when(F.grouping(d) == 0, F.lit(1 << i)).otherwise(F.lit(0))
    return total.cast("int").alias("mask")


def builtin_cube(df: DataFrame, dims, aggregates=None) -> DataFrame:
    """Sort/hash family: expand and aggregate in one job."""
    return df.cube(*dims).agg(mask_of(dims), *(aggregates or [F.count("*").alias("n")])).select("mask", *dims, *_names(aggregates))


def _names(aggregates) -> list[str]:
    return ["n"] if not aggregates else [a._jc.toString().rpartition(" AS ")[2].strip("`") for a in aggregates]


#: Rows whose cube a task makes at once.
PACKED_ROWS = 1 << 19


def pack_codes(codes: Column, dims: int, bits: int) -> Column:
    """Codes of less than 2^bits in one long, which has a bit for each grouped dimension above them."""
    if dims * (bits + 1) > 63:
        raise ValueError(f"{dims} codes of {bits} bits and a mask don't fit in a long")
    parts = [F.shiftleft(codes[i].cast("long"), i * bits) for i in range(dims)]
    return reduce(lambda a, b: a.bitwiseOR(b), parts, F.lit(((1 << dims) - 1) << dims * bits))


def packed_cube(counted: DataFrame, dims: int, bits: int) -> DataFrame:
    """mask, key, n: all cells, the apex of no rows too, from packed combinations (key, n).

    Every group-by of a task's combinations comes from one with a dimension
    more, so that they shrink on the way; cells meet those of other tasks once.
    """

    def one_less(key, n, i):
        key = key & ~(((1 << bits) - 1) << i * bits | 1 << dims * bits + i)
        order = np.argsort(key, kind="stable")
        key = key[order]
        starts = np.flatnonzero(np.r_[True, key[1:] != key[:-1]])
        return key[starts], np.add.reduceat(n[order], starts)

    def walk(key, n, first):
        yield pa.RecordBatch.from_arrays([pa.array(key), pa.array(n)], ["key", "n"])
        for i in range(first, dims):
            yield from walk(*one_less(key, n, i), i + 1)

    def run(batches):
        held = []
        for batch in batches:
            held.append((batch.column(0).to_numpy(), batch.column(1).to_numpy()))
            if sum(len(k) for k, _ in held) >= PACKED_ROWS:
                yield from walk(*map(np.concatenate, zip(*held, strict=True)), 0)
                held = []
        if sum(len(k) for k, _ in held):
            yield from walk(*map(np.concatenate, zip(*held, strict=True)), 0)

    finest = counted.groupBy("key").agg(F.sum("n").alias("n"))
    apex = counted.sparkSession.range(1).select(F.lit(0).cast("long").alias("key"), F.lit(0).cast("long").alias("n"))
    cells = finest.mapInArrow(run, "key long, n long").union(apex).groupBy("key").agg(F.sum("n").alias("n"))
    return cells.select(F.shiftright("key", dims * bits).cast("int").alias("mask"), "key", "n")


def multiway_cube(df: DataFrame, dims) -> DataFrame:
    """Finest group-by once; every coarser one from its smallest computed parent."""
    dims = list(dims)
    size = {r["d"]: r["c"] for r in df.select([F.count_distinct(d).alias(d) for d in dims]).unpivot([], dims, "d", "c").collect()}
    found = {tuple(dims): df.groupBy(*dims).agg(F.count("*").alias("n")).persist()}
    for k in range(len(dims) - 1, -1, -1):
        for part in combinations(dims, k):
            parents = [p for p in found if len(p) == k + 1 and set(part) <= set(p)]
            volume = lambda p: float(np.prod([size[d] for d in p]))
            parent = found[min(parents, key=volume)]
            found[part] = parent.groupBy(*part).agg(F.sum("n").alias("n")) if part else parent.agg(F.sum("n").alias("n")).where("n is not null")
    out = None
    for part, frame in found.items():
        mask = sum(1 << dims.index(d) for d in part)
        row = frame.select(F.lit(mask).alias("mask"), *[F.col(d) if d in part else F.lit(None).cast(df.schema[d].dataType).alias(d) for d in dims], "n")
        out = row if out is None else out.union(row)
    return out


def bottom_up_cube(coded: DataFrame, n_dims: int, min_support: int = 1) -> DataFrame:
    """mask, codes, n by recursive partitioning with support pruning, on coded rows (tid, codes).

    A task takes one value of one leading dimension and groups it by the later
    ones, so its group is that value's tuples: meant for local bases.
    """

    def below(table: pa.Table) -> pa.Table:
        lead = table.column("lead")[0].as_py()
        codes = np.asarray(table.column("codes").combine_chunks().flatten()).reshape(table.num_rows, -1)
        out: list[tuple[int, list[int], int]] = []

        def visit(rows, mask, key, start):
            if len(rows) < min_support:
                return
            out.append((mask, key, len(rows)))
            for d in range(start, n_dims):
                values = codes[rows, d]
                order = np.argsort(values, kind="stable")
                cut = np.flatnonzero(np.diff(values[order])) + 1
                for part in np.split(order, cut):
                    visit(rows[part], mask | 1 << d, [*key, int(values[part[0]])], d + 1)

        visit(np.arange(len(codes)), 1 << lead, [int(codes[0, lead])], lead + 1)
        return _as_cells(out)

    rows = coded.select("codes", F.posexplode("codes").alias("lead", "code"))
    cells = rows.groupBy("lead", "code").applyInArrow(below, CELL_COUNTS)
    return cells.union(_apex(coded, min_support))


def _by_lists(postings: DataFrame, n_dims: int) -> DataFrame:
    """Depth-first walk over a block's tid lists: a cell's list selects what stays of every later dimension's postings."""

    def walk(table: pa.Table) -> pa.Table:
        held: list[list[tuple[int, np.ndarray]]] = [[] for _ in range(n_dims)]
        for d, code, form, payload in zip(*(table.column(c).to_pylist() for c in ("frag", "code", "form", "payload")), strict=True):
            held[d].append((code, unpack(form, payload)))
        lists = []
        for cells in held:
            cells.sort(key=lambda x: x[0])
            offs = np.concatenate([x for _, x in cells]) if cells else np.empty(0, np.int64)
            lists.append((np.repeat([c for c, _ in cells], [len(x) for _, x in cells]).astype(np.int64), offs))
        member = np.zeros(BLOCK, bool)
        out: list[tuple[int, list[int], int]] = []

        def visit(lists, mask, key, start):
            for d in range(start, n_dims):
                codes, offs = lists[d]
                cut = np.flatnonzero(np.diff(codes)) + 1
                for lo, hi in zip([0, *cut], [*cut, len(codes)], strict=True):
                    if lo == hi:
                        continue
                    cell = mask | 1 << d, [*key, int(codes[lo])], int(hi - lo)
                    out.append(cell)
                    if d + 1 == n_dims:
                        continue
                    member[offs[lo:hi]] = True
                    stays = [None] * (d + 1) + [(c[m], o[m]) for c, o in lists[d + 1 :] for m in [member[o]]]
                    member[offs[lo:hi]] = False
                    visit(stays, cell[0], cell[1], d + 1)

        visit(lists, 0, [], 0)
        return _as_cells(out)

    return postings.select("frag", F.col("codes")[0].alias("code"), "block", "form", "payload").groupBy("block").applyInArrow(walk, CELL_COUNTS)


def _as_cells(out: list[tuple[int, list[int], int]]) -> pa.Table:
    cols = list(zip(*out, strict=True)) or [(), (), ()]
    return pa.table([pa.array(cols[0], pa.int32()), pa.array(cols[1], pa.list_(pa.int32())), pa.array(cols[2], pa.int64())], ["mask", "codes", "n"])


def _apex(coded: DataFrame, min_support: int) -> DataFrame:
    return coded.agg(F.count("*").alias("n")).where(F.col("n") >= max(1, min_support)).select(F.lit(0).alias("mask"), F.array().cast("array<int>").alias("codes"), "n")


def tree_cube(coded: DataFrame, n_dims: int, min_support: int = 1) -> DataFrame:
    """mask, codes, n from prefix trees, on coded rows (tid, codes): the tree-based family.

    Every block of tuples makes a tree with a level for each dimension.  A node's
    children give the cells that group its level; the children folded together,
    with subtrees that only one of them has shared, give those that don't.
    With a support, values too rare for any cell are one starred branch that no
    cell is read from, if the frequent ones are few enough to be sent to tasks.
    """
    keep = None
    if min_support > 1:
        often = coded.select(F.posexplode("codes").alias("d", "code")).groupBy("d", "code").count().where(F.col("count") >= min_support).select("d", "code")
        found = often.limit(HELD_VALUES + 1).collect()
        if len(found) <= HELD_VALUES:
            keep = [np.array(sorted(r["code"] for r in found if r["d"] == d), dtype=np.int64) for d in range(n_dims)]

    def fold(nodes):
        if len(nodes) == 1:
            return nodes[0]
        by: dict[int, list] = {}
        for _, children in nodes:
            for c, child in children.items():
                by.setdefault(c, []).append(child)
        return [sum(n for n, _ in nodes), {c: fold(same) for c, same in by.items()}]

    def grow(table: pa.Table) -> pa.Table:
        codes = np.asarray(table.column("codes").combine_chunks().flatten()).reshape(table.num_rows, -1).astype(np.int64)
        if keep is not None:
            codes = np.column_stack([np.where(np.isin(codes[:, d], keep[d]), codes[:, d], STAR) for d in range(n_dims)])
        root = [0, {}]
        for row, n in zip(*(x.tolist() for x in np.unique(codes, axis=0, return_counts=True)), strict=True):
            node = root
            for c in row:
                node = node[1].setdefault(c, [0, {}])
                node[0] += n
        out: list[tuple[int, list[int], int]] = []

        def walk(node, depth, mask, key):
            if depth == n_dims or not node[1]:
                return
            for c, child in node[1].items():
                if c != STAR:
                    out.append((mask | 1 << depth, [*key, c], child[0]))
                    walk(child, depth + 1, mask | 1 << depth, [*key, c])
            walk(fold(list(node[1].values())), depth + 1, mask, key)

        walk(root, 0, 0, [])
        return _as_cells(out)

    parts = coded.select(block_of(F.col("tid")).alias("block"), "codes").groupBy("block").applyInArrow(grow, CELL_COUNTS)
    return parts.groupBy("mask", "codes").agg(F.sum("n").alias("n")).where(F.col("n") >= min_support).union(_apex(coded, min_support))


def tidset_cube(coded: DataFrame, dims, cardinality, min_support: int = 1, order: str = "bfs") -> DataFrame:
    """mask, codes, n: one fragment holds all dimensions, so its cells are the (iceberg) cube.

    bfs extends all cells of a level with the postings of later dimensions and
    prunes, before the next level, those whose support over all blocks is too
    small; dfs walks down from every list within each block, after values of too
    little support went; block sorts a block's rows by key once per cuboid.
    """
    dims = tuple(dims)
    layout = Layout(dims, tuple(cardinality), FragmentPlan((dims,)))
    layout.check()
    apex = _apex(coded, min_support)
    if order == "block":
        cells = build_cells(coded, layout, min_support=min_support)
        return cells.groupBy("mask", "key").agg(F.first("codes").alias("codes"), F.sum(F.col("n").cast("long")).alias("n")).select("mask", "codes", "n").union(apex)

    def supported(cells: DataFrame) -> DataFrame:
        if min_support <= 1:
            return cells
        kept = cells.groupBy("mask", "key").agg(F.sum("n").alias("s")).where(F.col("s") >= min_support).select("mask", "key")
        return cells.join(kept, ["mask", "key"], "left_semi").select(*cells.columns)

    postings = invert(coded, layout)
    spots = coded.sparkSession.createDataFrame([(i, layout.bits(d)) for i, d in enumerate(dims)], "frag int, bits int")
    level = postings.join(F.broadcast(spots), "frag").select(
        F.lit(0).alias("frag"), F.expr("cast(shiftleft(1, frag) AS int)").alias("mask"), "key", "codes", "block", "n", "form", "payload", F.col("frag").alias("bit"), "bits"
    )
    level = supported(level)
    if order == "dfs":
        lists = level.select(F.col("bit").alias("frag"), "codes", "block", "form", "payload")
        return _by_lists(lists, len(dims)).groupBy("mask", "codes").agg(F.sum("n").alias("n")).where(F.col("n") >= min_support).union(apex)
    level = level.persist()
    fresh = level.select("bit", "bits", F.col("key").alias("code"), "block", F.col("form").alias("form2"), F.col("payload").alias("payload2"))
    level = level.drop("bit", "bits")
    levels = [level]
    for _ in range(1, len(dims)):
        met = level.join(fresh, "block").where(F.expr("shiftright(mask, bit) = 0")).select(
            "frag", F.expr("cast(mask | shiftleft(1, bit) AS int)").alias("mask"), F.expr("shiftleft(key, bits) | code").alias("key"), F.concat("codes", F.array(F.col("code").cast("int"))).alias("codes"), "block", "form", "payload", "form2", "payload2"
        )
        level = supported(intersect_pairs(met)).persist()
        if level.isEmpty():
            break
        levels.append(level)
    out = apex
    for cells in levels:
        out = out.union(cells.groupBy("mask", "key").agg(F.first("codes").alias("codes"), F.sum(F.col("n").cast("long")).alias("n")).select("mask", "codes", "n"))
    return out


def spread(cells: DataFrame, dims, value_of) -> DataFrame:
    """Codes of grouped dimensions into one column per dimension, null where not grouped; value_of(dim, code) decodes."""
    out = cells
    for i, d in enumerate(dims):
        # The position of a grouped dimension among the codes is the number of grouped ones before it.
        before = F.bit_count(F.col("mask").bitwiseAND(F.lit((1 << i) - 1)))
        code = F.when(F.col("mask").bitwiseAND(F.lit(1 << i)) != 0, F.try_element_at("codes", before + 1))
        out = out.withColumn(d, value_of(d, code))
    return out.drop("codes")
