"""Point, subcube and full-cube queries over fragment cubes, one or many at once.

The lists that the queries need meet once, by block.  There a query's pinned
lists are united within a fragment and intersected across fragments, and the
surviving tids look up their codes in the explored cuboids.  What leaves a
block is the local base: counts of code combinations, or tids where measures
must be fetched.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.lists import BITMAP_BYTES, BLOCK, as_bits, unpack
from ..plans.planner import QueryPlan
from .measures import Measure

#: Queries of a batch; their plans are sent to every task.
MOST_QUERIES = 100_000
#: Single cells that a filter names; more are a broadcast join.
FILTER_KEYS = 500
DEAD = -1
LOCAL = "qid int, codes array<int>, n long"
LOCAL_TIDS = "qid int, codes array<int>, tid long"
ALL = -1


def fetch(cells: DataFrame, plans: dict[int, QueryPlan], pins: bool = True, explores: bool = True) -> DataFrame:
    """The cells that the plans read: pinned ones by key, explored cuboids whole, fused ones by their pinned codes."""
    if len(plans) > MOST_QUERIES:
        raise ValueError(f"more than {MOST_QUERIES} queries: answer them in batches")
    keys = sorted({(f, m, k) for p in plans.values() for f, m, ks in p.pins for k in ks}) if pins and not all(p.empty for p in plans.values()) else []
    whole = sorted({(f, m) for p in plans.values() if not p.empty for f, m, _ in p.explores}) if explores else []
    cond = F.lit(False)
    for f, m in whole:
        cond = cond | ((F.col("frag") == f) & (F.col("mask") == m))
    fused = [x for p in plans.values() if not p.empty for x in p.fused] if explores else []
    for f, m, order, allowed in fused:
        own = (F.col("frag") == f) & (F.col("mask") == m)
        for i, d in enumerate(order):
            if d in allowed and len(allowed[d]) <= FILTER_KEYS:
                own = own & F.col("codes")[i].isin(allowed[d])
        cond = cond | own
    if len(keys) <= FILTER_KEYS:
        by: dict[tuple[int, int], list[int]] = {}
        for f, m, k in keys:
            by.setdefault((f, m), []).append(k)
        for (f, m), ks in by.items():
            cond = cond | ((F.col("frag") == f) & (F.col("mask") == m) & F.col("key").isin(ks))
        return cells.where(cond)
    named = cells.sparkSession.createDataFrame([k for k in keys if k[:2] not in set(whole)], "frag int, mask int, key long")
    found = cells.join(F.broadcast(named), ["frag", "mask", "key"], "left_semi").select(*cells.columns)
    return found.union(cells.where(cond)) if whole or fused else found


def _kernel(plans: dict[int, QueryPlan], orders: dict[int, list[str]], want_tids: bool):
    def run(table: pa.Table) -> pa.Table:
        cols = {c: table.column(c).to_pylist() for c in ("frag", "mask", "key", "form", "payload")}
        block = table.column("block")[0].as_py()
        single: dict[tuple, list[int]] = {}
        cuboid: dict[tuple, list[int]] = {}
        dead = None
        for i, (f, m, k) in enumerate(zip(cols["frag"], cols["mask"], cols["key"], strict=True)):
            if f == DEAD:
                bits = as_bits(cols["form"][i], cols["payload"][i])
                dead = bits if dead is None else dead | bits
            else:
                single.setdefault((f, m, k), []).append(i)
                cuboid.setdefault((f, m), []).append(i)
        bits_of: dict[tuple, np.ndarray] = {}
        place_of: dict[tuple, tuple] = {}
        all_codes = table.column("codes")

        def bits(cell):
            got = bits_of.get(cell)
            if got is None:
                got = np.zeros(BITMAP_BYTES, np.uint8)
                for i in single.get(cell, ()):
                    got = got | as_bits(cols["form"][i], cols["payload"][i])
                bits_of[cell] = got
            return got

        def places(f, m):
            """Which row of `codes` each offset of the block has in a cuboid, -1 if none."""
            got = place_of.get((f, m))
            if got is None:
                rows = cuboid.get((f, m), [])
                at = np.full(BLOCK, -1, dtype=np.int32)
                for n, i in enumerate(rows):
                    at[unpack(cols["form"][i], cols["payload"][i])] = n
                codes = np.asarray(all_codes.take(pa.array(rows, pa.int64())).combine_chunks().flatten(), dtype=np.int32).reshape(len(rows), -1) if rows else np.empty((0, m.bit_count()), np.int32)
                got = place_of[f, m] = (at, codes)
            return got

        qids, codes_out, numbers = [], [], []
        for qid, plan in plans.items():
            if plan.empty:
                continue
            base = None
            for f, m, keys in plan.pins:
                one = bits((f, m, keys[0]))
                for k in keys[1:]:
                    one = one | bits((f, m, k))
                base = one if base is None else base & one
                if not base.any():
                    break
            for f, m, dims, allowed in plan.fused:
                at, codes = places(f, m)
                fits = np.ones(len(codes), bool)
                for i, d in enumerate(dims):
                    if d in allowed:
                        fits &= np.isin(codes[:, i], allowed[d])
                one = np.packbits(np.r_[fits, False][at], bitorder="little")
                base = one if base is None else base & one
            if base is None:
                at, _ = places(*plan.explores[0][:2])
                base = np.packbits(at >= 0, bitorder="little")
            if dead is not None:
                base = base & ~dead
            offs = np.flatnonzero(np.unpackbits(base, bitorder="little"))
            if not len(offs):
                continue
            found = {}
            for f, m, dims in [*plan.explores, *(x[:3] for x in plan.fused)]:
                at, codes = places(f, m)
                got = codes[at[offs]]
                found.update({d: got[:, i] for i, d in enumerate(dims)})
            q = np.column_stack([found[d] for d in orders[qid]]) if orders[qid] else np.empty((len(offs), 0), np.int32)
            if want_tids:
                n = (block - 1) * BLOCK + 1 + offs
            elif q.shape[1]:
                q, n = np.unique(q, axis=0, return_counts=True)
            else:
                q, n = q[:1], np.array([len(offs)])
            qids.append(np.full(len(n), qid, np.int32))
            codes_out += q.tolist()
            numbers.append(n)
        flat = lambda xs, t: pa.array(np.concatenate(xs) if xs else [], t)
        return pa.Table.from_arrays([flat(qids, pa.int32()), pa.array(codes_out, pa.list_(pa.int32())), flat(numbers, pa.int64())], ["qid", "codes", "tid" if want_tids else "n"])

    return run


def local_base(cells: DataFrame, plans: dict[int, QueryPlan], orders: dict[int, list[str]], want_tids: bool, tombstones: DataFrame | None = None) -> DataFrame:
    """qid, codes (in the query's order), and n or tid: what is left of every query, from every block."""
    rows = fetch(cells, plans).select("frag", "mask", "key", "codes", "block", "form", "payload")
    if tombstones is not None:
        dead = tombstones.select(F.lit(DEAD).alias("frag"), F.lit(0).alias("mask"), F.lit(0).cast("long").alias("key"), F.array().cast("array<int>").alias("codes"), "block", "form", "payload")
        rows = rows.union(dead)
    return rows.groupBy("block").applyInArrow(_kernel(plans, orders, want_tids), LOCAL_TIDS if want_tids else LOCAL)


def pruned_base(cells: DataFrame, plans: dict[int, QueryPlan], orders: dict[int, list[str]], want_tids: bool, tombstones: DataFrame | None = None) -> DataFrame:
    """The same, but explored cells are read only in blocks in which pinned tids survive."""
    pinned = {q: QueryPlan(p.pins, empty=p.empty) for q, p in plans.items() if p.pins}
    free = [q for q, p in plans.items() if not p.pins and not p.empty]
    if free or not pinned:
        return local_base(cells, plans, orders, want_tids, tombstones)
    first = local_base(cells, pinned, {q: [] for q in pinned}, True, tombstones)
    blocks = first.select(F.bitmap_bucket_number("tid").alias("block")).distinct()
    return local_base(cells.join(blocks, "block", "left_semi").select(*cells.columns), plans, orders, want_tids, tombstones)


def forward_base(cells: DataFrame, forward: DataFrame, plans: dict[int, QueryPlan], orders: dict[int, list[str]], dims: tuple[str, ...], tombstones: DataFrame | None = None) -> DataFrame:
    """Pinned tids look up their explored codes in the coded base table instead."""
    pinned = {q: QueryPlan(p.pins, empty=p.empty) for q, p in plans.items()}
    base = local_base(cells, pinned, {q: [] for q in pinned}, True, tombstones).select("qid", "tid")
    spots = F.create_map(*[x for q, o in orders.items() for x in (F.lit(q), F.array(*[F.lit(dims.index(d)) for d in o]).cast("array<int>"))])
    picked = F.transform(F.element_at(spots, F.col("qid")), lambda i: F.element_at(F.col("codes"), i + 1))
    return base.hint("merge").join(forward, "tid").select("qid", picked.alias("codes"), "tid")


# ------------------------------------------------------------------ the local cube


def expand(local: DataFrame, width: int) -> DataFrame:
    """Every group-by of the explored dimensions: mask, and codes with ALL where a dimension is not grouped."""
    masks = F.explode(F.sequence(F.lit(0), F.call_function("shiftleft", F.lit(1), F.size("codes")) - 1)) if width else F.explode(F.array(F.lit(0)))
    rows = local.withColumn("mask", masks)
    kept = F.transform("codes", lambda c, i: F.when(F.expr("mask").bitwiseAND(F.call_function("shiftleft", F.lit(1), i)) != 0, c).otherwise(F.lit(ALL)))
    return rows.withColumn("codes", kept)


PARTS = ("count", "sum", "avg", "min", "max")


def cube_of(local: DataFrame, measures: DataFrame | None, wanted: list[Measure], width: int) -> DataFrame:
    """qid, mask, codes and the measures.  Tuples are brought down to distinct combinations before they are expanded."""
    if all(m.kind == "count" for m in wanted) and "n" in local.columns:
        finest = local.groupBy("qid", "codes").agg(F.sum("n").alias("n"))
        return expand(finest, width).groupBy("qid", "mask", "codes").agg(*[F.sum("n").alias(m.alias) for m in wanted])
    # Tids compress so well that their size would tell Spark to broadcast millions of them.
    rows = local if measures is None else local.hint("merge").join(measures, "tid")
    if not all(m.kind in PARTS for m in wanted):
        return expand(rows, width).groupBy("qid", "mask", "codes").agg(*[m.column() for m in wanted])
    parts = {"_n": F.count("*")}
    for m in wanted:
        if m.of:
            x = F.col(m.of).cast("long")
            parts |= {f"_count_{m.of}": F.count(x), f"_sum_{m.of}": F.sum(x), f"_min_{m.of}": F.min(x), f"_max_{m.of}": F.max(x)}
    finest = rows.groupBy("qid", "codes").agg(*[c.alias(k) for k, c in parts.items()])
    out = []
    for m in wanted:
        if m.kind == "count":
            out.append(F.sum("_n").alias(m.alias))
        elif m.kind in ("min", "max"):
            out.append(getattr(F, m.kind)(f"_{m.kind}_{m.of}").alias(m.alias))
        else:
            s = F.sum(f"_sum_{m.of}")
            out.append((s if m.kind == "sum" else s.cast("double") / F.sum(f"_count_{m.of}")).alias(m.alias))
    return expand(finest, width).groupBy("qid", "mask", "codes").agg(*out)
