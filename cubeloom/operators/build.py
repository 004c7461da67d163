"""Fragment cubes: for every non-empty cell its tids, block by block.

cells: frag, mask, key, codes, block, n, form, payload.  key packs a cell's
codes into one long, so that Parquet statistics prune lookups; a row never
holds more than one block's tids.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.lists import BITMAP_BYTES, BLOCK, DENSE, block_of, offset_of, pack, unpack
from ..plans.fragments import FragmentPlan

CELLS = "frag int, mask int, key long, codes array<int>, block long, n int, form tinyint, payload binary"


@dataclass(frozen=True)
class Layout:
    """Where a dimension's codes stand, and how many bits they take in a key."""

    dims: tuple[str, ...]
    cardinality: tuple[int, ...]
    plan: FragmentPlan
    #: Codes that keys leave room for, so that new values need no rebuild; the cardinality if empty.
    capacity: tuple[int, ...] = ()

    def bits(self, dim: str) -> int:
        return max(1, ((self.capacity or self.cardinality)[self.dims.index(dim)]).bit_length())

    def key(self, frag: int, mask: int, codes) -> int:
        out = 0
        for d, c in zip(self.plan.dims_of(frag, mask), codes, strict=True):
            out = out << self.bits(d) | c
        return out

    def check(self) -> None:
        for g in self.plan.groups:
            if sum(map(self.bits, g)) > 62:
                raise ValueError(f"the codes of fragment {g} don't fit in a key; make it narrower")


def with_block(coded: DataFrame) -> DataFrame:
    return coded.select(block_of(F.col("tid")).alias("block"), offset_of(F.col("tid")).alias("off"), "codes")


# ------------------------------------------------------------------ three routes


def build_cells(coded: DataFrame, layout: Layout, route: str = "block", min_support: int = 1, mode: str = "auto", only=None) -> DataFrame:
    """Cells of all fragments (or of those in `only`) from coded rows (tid, codes)."""
    layout.check()
    frags = [f for f in range(len(layout.plan.groups)) if only is None or f in only]
    out = {"block": _by_block, "expand": _by_expansion, "intersect": _by_intersection}[route](coded, layout, frags, mode)
    if min_support > 1:
        kept = out.groupBy("frag", "mask", "key").agg(F.sum("n").alias("support")).where(F.col("support") >= min_support)
        out = out.join(kept.drop("support"), ["frag", "mask", "key"], "left_semi").select(*[c.split()[0] for c in CELLS.split(", ")])
    return out


def _by_block(coded: DataFrame, layout: Layout, frags: list[int], mode: str) -> DataFrame:
    """One shuffle of the base rows; a block's rows are sorted by key once per cuboid."""

    def cells(table: pa.Table) -> pa.Table:
        off = table.column("off").to_numpy()
        codes = np.asarray(table.column("codes").combine_chunks().flatten()).reshape(len(off), -1)
        order = np.argsort(off, kind="stable")
        return pa.concat_tables(block_cells(table.column("block")[0].as_py(), off[order], codes[order], layout, frags, mode))

    return with_block(coded).groupBy("block").applyInArrow(cells, CELLS)


def block_cells(block: int, off: np.ndarray, codes: np.ndarray, layout: Layout, frags, mode: str) -> list[pa.Table]:
    """A table per cuboid; sparse cells share one buffer of offsets."""
    out = []
    names = [c.split()[0] for c in CELLS.split(", ")]
    for f in frags:
        group = layout.plan.groups[f]
        at = [layout.dims.index(d) for d in group]
        for mask in range(1, 1 << len(group)):
            use = [a for i, a in enumerate(at) if mask >> i & 1]
            key = np.zeros(len(off), dtype=np.int64)
            for a in use:
                key = key << layout.bits(layout.dims[a]) | codes[:, a]
            order = np.argsort(key, kind="stable")
            sorted_key = key[order]
            starts = np.flatnonzero(np.r_[True, sorted_key[1:] != sorted_key[:-1]])
            n = np.diff(np.r_[starts, len(off)])
            forms = np.zeros(len(n), np.int8)
            if mode == "array" or mode == "auto" and n.max(initial=0) <= DENSE:
                ends = np.r_[starts, len(off)].astype(np.int32) * 2
                lists = pa.Array.from_buffers(pa.binary(), len(n), [None, pa.py_buffer(ends.tobytes()), pa.py_buffer(off[order].astype("<u2").tobytes())])
            else:
                packed = [pack(off[order[s : s + k]], mode) for s, k in zip(starts.tolist(), n.tolist(), strict=True)]
                forms = np.array([p[0] for p in packed], np.int8)
                lists = pa.array([p[1] for p in packed], pa.binary())
            flat = pa.array(np.ascontiguousarray(codes[order[starts]][:, use], dtype=np.int32).ravel())
            cell_codes = pa.ListArray.from_arrays(pa.array(np.arange(len(n) + 1, dtype=np.int32) * len(use)), flat)
            same = lambda v, t: pa.array(np.full(len(n), v), t)  # noqa: B023, E731
            columns = [same(f, pa.int32()), same(mask, pa.int32()), pa.array(sorted_key[starts]), cell_codes, same(block, pa.int64()), pa.array(n, pa.int32()), pa.array(forms), lists]
            out.append(pa.Table.from_arrays(columns, names))
    return out


def _by_expansion(coded: DataFrame, layout: Layout, frags: list[int], mode: str) -> DataFrame:
    """Every row emits a key per cuboid; grouping gathers a block's offsets."""
    keys = []
    for f in frags:
        for mask in range(1, 1 << len(layout.plan.groups[f])):
            use = [layout.dims.index(d) for d in layout.plan.dims_of(f, mask)]
            key = F.lit(0).cast("long")
            for a in use:
                key = F.shiftleft(key, layout.bits(layout.dims[a])).bitwiseOR(F.col("codes")[a])
            keys.append(F.struct(F.lit(f).alias("frag"), F.lit(mask).alias("mask"), key.alias("key"), F.array(*[F.col("codes")[a] for a in use]).alias("codes")))
    rows = with_block(coded).select("block", "off", F.explode(F.array(*keys)).alias("c")).select("block", "off", "c.*")
    held = rows.groupBy("frag", "mask", "key", "codes", "block").agg(F.array_sort(F.collect_list("off")).alias("offs"))
    return _packed(held, mode)


def _packed(held: DataFrame, mode: str) -> DataFrame:
    def run(batches):
        for b in batches:
            rows = [pack(np.asarray(x, dtype=np.int64), mode) for x in b.column("offs").to_pylist()]
            sizes = pa.array([len(x) for x in b.column("offs").to_pylist()], pa.int32())
            front = [b.column(c) for c in ("frag", "mask", "key", "codes", "block")]
            yield pa.RecordBatch.from_arrays([*front, sizes, pa.array([r[0] for r in rows], pa.int8()), pa.array([r[1] for r in rows], pa.binary())], [c.split()[0] for c in CELLS.split(", ")])

    return held.select("frag", "mask", "key", "codes", "block", "offs").mapInArrow(run, CELLS)


def invert(coded: DataFrame, layout: Layout, mode: str = "auto") -> DataFrame:
    """One-dimensional postings: cells of the plan in which every dimension is a fragment."""
    single = Layout(layout.dims, layout.cardinality, FragmentPlan(tuple((d,) for d in layout.dims)))
    return build_cells(coded, single, "block", mode=mode)


def _by_intersection(coded: DataFrame, layout: Layout, frags: list[int], mode: str) -> DataFrame:
    """Level by level: cells meet the postings of a later dimension of their fragment in each block."""
    postings = invert(coded, layout, mode).select(F.col("frag").alias("dim"), F.col("codes")[0].alias("code"), "block", "n", "form", "payload")
    steps = [(f, i, layout.dims.index(d), layout.bits(d)) for f in frags for i, d in enumerate(layout.plan.groups[f])]
    spark = coded.sparkSession
    places = F.broadcast(spark.createDataFrame(steps, "frag int, bit int, dim int, bits int"))
    fresh = postings.join(places, "dim").select("frag", "bit", "bits", "code", "block", F.col("form").alias("form2"), F.col("payload").alias("payload2"), F.col("n").alias("n2"))
    level = fresh.select(
        "frag", F.expr("cast(shiftleft(1, bit) AS int)").alias("mask"), F.col("code").cast("long").alias("key"), F.array("code").alias("codes"), "block", F.col("n2").alias("n"), F.col("form2").alias("form"), F.col("payload2").alias("payload")
    )
    levels = [level]
    for _ in range(1, max(len(layout.plan.groups[f]) for f in frags)):
        met = level.join(fresh, ["frag", "block"]).where(F.expr("shiftright(mask, bit) = 0"))
        met = met.select(
            "frag",
            F.expr("cast(mask | shiftleft(1, bit) AS int)").alias("mask"),
            F.expr("shiftleft(key, bits) | code").alias("key"),
            F.concat("codes", F.array("code")).alias("codes"),
            "block",
            "form",
            "payload",
            "form2",
            "payload2",
        )
        level = intersect_pairs(met, mode)
        levels.append(level)
    out = levels[0]
    for more in levels[1:]:
        out = out.union(more)
    return out


def intersect_pairs(met: DataFrame, mode: str = "auto") -> DataFrame:
    """Cells from rows that hold two lists each (form, payload, form2, payload2); empty ones go."""

    def run(batches):
        for b in batches:
            forms, lists, sizes, keep = [], [], [], []
            for f1, p1, f2, p2 in zip(*(b.column(c).to_pylist() for c in ("form", "payload", "form2", "payload2")), strict=True):
                both = np.intersect1d(unpack(f1, p1), unpack(f2, p2), assume_unique=True)
                keep.append(len(both) > 0)
                if len(both):
                    form, payload = pack(both, mode)
                    forms.append(form)
                    lists.append(payload)
                    sizes.append(len(both))
            front = pa.RecordBatch.from_arrays([b.column(c) for c in ("frag", "mask", "key", "codes", "block")], ["frag", "mask", "key", "codes", "block"]).filter(pa.array(keep, pa.bool_()))
            yield pa.RecordBatch.from_arrays([*front.columns, pa.array(sizes, pa.int32()), pa.array(forms, pa.int8()), pa.array(lists, pa.binary())], [c.split()[0] for c in CELLS.split(", ")])

    return met.mapInArrow(run, CELLS)


# ------------------------------------------------------------------ statistics


def cell_stats(cells: DataFrame) -> DataFrame:
    """frag, mask, key, codes, n, pages (4 KB pages of 4-byte tids) of every cell."""
    return cells.groupBy("frag", "mask", "key").agg(F.first("codes").alias("codes"), F.sum(F.col("n").cast("long")).alias("n")).withColumn("pages", F.ceil(F.col("n") / 1024).cast("long"))


def tids(cells: DataFrame) -> DataFrame:
    """One row per tid of every cell."""

    def run(batches):
        for b in batches:
            lists = [unpack(f, p) for f, p in zip(b.column("form").to_pylist(), b.column("payload").to_pylist(), strict=True)]
            sizes = [len(x) for x in lists]
            at = pa.array(np.repeat(np.arange(len(lists)), sizes))
            block = b.column("block").to_numpy()
            tid = np.concatenate([(block[i] - 1) * BLOCK + 1 + x for i, x in enumerate(lists)]) if lists else np.empty(0, np.int64)
            yield pa.RecordBatch.from_arrays([b.column(c).take(at) for c in ("frag", "mask", "key", "codes")] + [pa.array(tid, pa.int64())], ["frag", "mask", "key", "codes", "tid"])

    return cells.mapInArrow(run, "frag int, mask int, key long, codes array<int>, tid long")


def cell_measures(cells: DataFrame, measures: DataFrame, aggregates) -> DataFrame:
    """Measures of every cell from the tid -> measure array."""
    return tids(cells).join(measures, "tid").groupBy("frag", "mask", "key", "codes").agg(*aggregates)


def storage(cells: DataFrame) -> DataFrame:
    """Units (tids) and bytes that every cuboid takes."""
    return cells.groupBy("frag", "mask").agg(
        F.sum(F.col("n").cast("long")).alias("units"), F.sum(F.length("payload").cast("long")).alias("bytes"), F.countDistinct("key").alias("cells")
    )


assert BITMAP_BYTES == 4096
