"""HighDimCube: fragment cubes of a table, their maintenance, and the queries over them."""

from __future__ import annotations

import json
from dataclasses import dataclass, field, replace

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.lists import BLOCK, as_bits, block_of, offset_of, pack, unpack
from ..plans.fragments import FragmentPlan, group_consecutive
from ..plans.planner import MOST_CELLS, QueryPlan, is_numeric, make_plan, text_of
from ..plans.query import CubeQuery, Range
from . import answer as ans
from . import coding
from .build import CELLS, Layout, build_cells, cell_stats, intersect_pairs, storage, tids
from .coding import assign_tids, build_dictionary, count_values, encode, held_dictionary
from .measures import Measure, build_measures

NAMES = [c.split()[0] for c in CELLS.split(", ")]
#: Values of a dimension that a decoding expression may list; beyond, a join decodes.
INLINE_VALUES = 500
#: Fragments, from here downwards, of cells that stand for all values of a pin.
UNITED = -2


@dataclass
class HighDimCube:
    spark: SparkSession
    layout: Layout
    cells: DataFrame
    #: Values by dimension in code order; None if codes are the values plus one.
    held: dict[str, list[str]] | None
    #: Spark types of the dimensions.
    kinds: dict[str, str]
    coded: DataFrame | None = None
    measures: DataFrame | None = None
    tombstones: DataFrame | None = None
    #: dim, code, value; where the values are too many to be held. Then held is empty.
    dictionary: DataFrame | None = None
    _stats: DataFrame | None = field(default=None, repr=False)

    # -------------------------------------------------------------- building

    @classmethod
    def build(cls, df: DataFrame, dims, measures=(), plan: FragmentPlan | None = None, width: int = 3, key: str | None = None, route: str = "block", mode: str = "auto", min_support: int = 1) -> HighDimCube:
        """From a wide table; it needs a column tid, or gets one from key or its place in the files.

        Values beyond coding.HELD_VALUES are encoded and decoded by joins, not on the driver.
        """
        dims = tuple(dims)
        if "tid" not in df.columns:
            df = assign_tids(df, key)
        counted = count_values(df, dims).persist()
        if len(counted.select("dim").limit(coding.HELD_VALUES + 1).collect()) > coding.HELD_VALUES:
            out = cls._build_large(df, dims, counted, measures, plan or group_consecutive(dims, width), route, mode, min_support)
            counted.unpersist()
            return out
        held = held_dictionary(coding.rank_values(counted))
        counted.unpersist()
        plan = plan or group_consecutive(dims, width)
        size = tuple(len(held.get(d, [])) for d in dims)
        layout = Layout(dims, size, plan, tuple(2 * s + 2 for s in size))
        coded = encode(df, dims, held)
        kinds = {d: df.schema[d].dataType.simpleString() for d in dims}
        array = build_measures(df, list(measures)) if measures else None
        return cls(df.sparkSession, layout, build_cells(coded, layout, route, min_support, mode), held, kinds, coded, array)

    @classmethod
    def _build_large(cls, df: DataFrame, dims, counted: DataFrame, measures, plan: FragmentPlan, route: str, mode: str, min_support: int) -> HighDimCube:
        numbered, sizes = coding.number_values(counted)
        # Codes must not be given out anew for every use.
        numbered = coding.kept(numbered)
        size = tuple(sizes.get(d, 0) for d in dims)
        layout = Layout(dims, size, plan, tuple(2 * s + 2 for s in size))
        coded = coding.kept(coding.encode_joined(df, dims, numbered))
        kinds = {d: df.schema[d].dataType.simpleString() for d in dims}
        array = build_measures(df, list(measures)) if measures else None
        return cls(df.sparkSession, layout, build_cells(coded, layout, route, min_support, mode), {}, kinds, coded, array, dictionary=numbered)

    @classmethod
    def from_codes(cls, coded: DataFrame, dims, cardinality, plan: FragmentPlan | None = None, width: int = 3, measures: DataFrame | None = None, route: str = "block", mode: str = "auto") -> HighDimCube:
        """From rows (tid, codes) whose codes are small integers plus one."""
        dims = tuple(dims)
        layout = Layout(dims, tuple(cardinality), plan or group_consecutive(dims, width))
        return cls(coded.sparkSession, layout, build_cells(coded, layout, route, 1, mode), None, dict.fromkeys(dims, "int"), coded, measures)

    def cache(self, dims=None) -> HighDimCube:
        """Keep the cells of the fragments that hold dims (all if None) in memory."""
        if dims is None:
            out = replace(self, cells=self.cells.persist(), coded=None if self.coded is None else self.coded.persist(), measures=None if self.measures is None else self.measures.persist())
        else:
            frags = [f for f, g in enumerate(self.layout.plan.groups) if set(g) & set(dims)]
            out = replace(self, cells=self.cells.where(F.col("frag").isin(frags)).persist())
        return out

    def evict(self) -> None:
        for df in (self.cells, self.coded, self.measures):
            if df is not None:
                df.unpersist()

    def stats(self) -> DataFrame:
        """frag, mask, key, codes, n, pages of every cell, deletions counted."""
        if self._stats is None:
            self._stats = cell_stats(self.live_cells())
        return self._stats

    def live_cells(self) -> DataFrame:
        """Cells without deleted tids."""
        return self.cells if self.tombstones is None else without(self.cells, self.tombstones)

    # -------------------------------------------------------------- querying

    def plans(self, queries: dict[int, CubeQuery], fuse: bool = False) -> dict[int, QueryPlan]:
        return self._planned(queries, fuse)[0]

    def _planned(self, queries: dict[int, CubeQuery], fuse: bool = False) -> tuple[dict[int, QueryPlan], DataFrame]:
        """Plans, and the cells that they read: with a cell more for each pin of a large dictionary that means over MOST_CELLS values."""
        if self.dictionary is None:
            return {q: make_plan(self.layout, self.held, c, self.kinds, fuse) for q, c in queries.items()}, self.cells
        cells, named = self.cells, {}
        found = self._pinned_codes(queries)
        for name, (dim, codes) in found.items():
            if isinstance(codes, DataFrame):
                named[name] = UNITED - len(named)
                frag = next(f for f, g in enumerate(self.layout.plan.groups) if dim in g)
                own = self.cells.where((F.col("frag") == frag) & (F.col("mask") == self.layout.plan.mask(frag, [dim])))
                met = own.join(codes.hint("merge"), F.col("codes")[0] == F.col("_code"), "left_semi")
                cells = cells.unionByName(met.withColumn("frag", F.lit(named[name])).withColumn("mask", F.lit(0)).withColumn("key", F.lit(0).cast("long")))
        plans = {}
        for q, c in queries.items():
            pins = {d: (d, json.dumps([repr(v)])) for d, v in c.pins.items()}
            plans[q] = make_plan(self.layout, None, replace(c, pins={d: found[n][1] for d, n in pins.items() if n not in named}), None, fuse)
            if not plans[q].empty:
                plans[q].pins += [(named[n], 0, [0]) for n in pins.values() if n in named]
        return plans, cells

    def _pinned_codes(self, queries: dict[int, CubeQuery]) -> dict[tuple, tuple[str, list[int | None] | DataFrame]]:
        """Codes (less one) for pinned values, which are looked up in the dictionary; beyond MOST_CELLS they stay a table (_code)."""
        wanted = {(d, json.dumps([repr(v)])): (d, v) for c in queries.values() for d, v in c.pins.items()}
        found: dict[tuple, tuple[str, list[int | None] | DataFrame]] = {}
        for name, (dim, value) in wanted.items():
            own, col = self.dictionary.where(F.col("dim") == dim), F.col("value")
            if value is None:
                found[name] = dim, [None]
                continue
            numeric = is_numeric(self.kinds[dim], ())
            turn = (lambda x: x.cast("decimal(38,10)") if self.kinds[dim] not in ("float", "double") else x.cast("double")) if numeric else (lambda x: x)  # noqa: B023
            if isinstance(value, Range):
                for end, op in ((value.low, "ge"), (value.high, "le")):
                    if end is not None:
                        bound = turn(F.lit(text_of(end)))
                        own = own.where(turn(col) >= bound if op == "ge" else turn(col) <= bound)
            else:
                values = list(value) if isinstance(value, (list, tuple, set, frozenset)) else [value]
                own = own.where(turn(col).isin([turn(F.lit(text_of(v))) for v in values if v is not None]))
            null = isinstance(value, (list, tuple, set, frozenset)) and None in value
            codes = [r["code"] - 1 for r in own.select("code").limit(MOST_CELLS + 1).collect()]
            if len(codes) > MOST_CELLS:
                table = own.select(F.col("code").alias("_code"))
                found[name] = dim, table.union(self.spark.range(1).select(F.lit(0))) if null else table
            else:
                found[name] = dim, [*codes, None] if null else codes
        return found

    def _local(self, queries: dict[int, CubeQuery], want_tids: bool, explore: str) -> DataFrame:
        (plans, cells), orders = self._planned(queries, explore == "fused"), {q: list(c.explore) for q, c in queries.items()}
        if explore == "forward" and all(p.pins or p.empty for p in plans.values()):
            got = ans.forward_base(cells, self.coded, plans, orders, self.layout.dims, self.tombstones)
            return got if want_tids else got.groupBy("qid", "codes").agg(F.count("*").alias("n"))
        way = ans.pruned_base if explore == "pruned" else ans.local_base
        return way(cells, plans, orders, want_tids, self.tombstones)

    def answer_batch(self, queries: dict[int, CubeQuery], explore: str = "inverted") -> DataFrame:
        """qid, mask, codes (in each query's order; ALL where not grouped) and the measures, for all queries in one job.

        explore says how explored codes are found: "inverted" reads the cuboids' lists, "pruned" only where pinned
        tuples are left, "forward" the coded rows; "fused" reads, of fragments that hold both, the cells that are
        pinned and explored at once.  Every row has the measures of all queries, in the order in which they are first asked for.
        """
        wanted = [Measure.parse(m) for m in dict.fromkeys(m for q in queries.values() for m in q.measures)]
        apex = {q: c for q, c in queries.items() if c.kind == "apex"}
        queries = {q: c if c.pins or c.explore else replace(c, explore=self.layout.dims[:1]) for q, c in queries.items()}
        counts = all(m.kind == "count" for m in wanted)
        local = self._local(queries, not counts, explore)
        if apex:
            local = local.withColumn("codes", F.when(F.col("qid").isin(list(apex)), F.array().cast("array<int>")).otherwise(F.col("codes")))
        return ans.cube_of(local, None if counts else self.measures, wanted, max(len(c.explore) for c in queries.values()))

    def answer(self, query: CubeQuery, explore: str = "inverted", emit_zero: bool = False) -> DataFrame:
        """mask, the explored dimensions (null where not grouped) and the measures; a point has its measures alone.

        An empty base gives no row, unless emit_zero asks a point query for a count of 0.
        """
        wanted = [Measure.parse(m) for m in query.measures]
        plans, cells = self._planned({0: query})
        plan = plans[0]
        if query.kind == "point" and wanted == [Measure("count")] and not plan.empty and len(plan.pins) == 1 and self.tombstones is None:
            # One fragment covers the pins: the lists' sizes are the answer.
            f, m, keys = plan.pins[0]
            own = cells.where((F.col("frag") == f) & (F.col("mask") == m) & F.col("key").isin(keys))
            out = own.agg(F.sum(F.col("n").cast("long")).alias("n")).where("n > 0")
        else:
            out = self.answer_batch({0: query}, explore)
            names = [m.alias for m in wanted]
            out = self.decoded(out, query.explore).select(*(["mask"] if query.explore else []), *query.explore, *names)
        if emit_zero and query.kind == "point":
            out = self.spark.range(1).select(F.lit(0).alias("_z")).join(out, how="left").select(F.coalesce("n", F.lit(0)).alias("n"))
        return out

    def point(self, *measures: str, **pins) -> DataFrame:
        return self.answer(CubeQuery(pins, (), measures or ("count",)))

    def subcube(self, pins: dict, explore, *measures: str) -> DataFrame:
        return self.answer(CubeQuery(pins, tuple(explore), measures or ("count",)))

    def full_cube(self, explore, *measures: str) -> DataFrame:
        return self.answer(CubeQuery({}, tuple(explore), measures or ("count",)))

    def pivot(self, query: CubeQuery, rows: str, column: str, values) -> DataFrame:
        """Cross table of the finest cells of a query over two explored dimensions."""
        finest = self.answer(query).where(F.col("mask") == (1 << len(query.explore)) - 1)
        return finest.groupBy(rows).pivot(column, list(values)).agg(F.sum("n"))

    def decoded(self, df: DataFrame, dims, column: str = "codes") -> DataFrame:
        for i, d in enumerate(dims):
            code = F.col(column)[i]
            if self.dictionary is not None:
                own = self.dictionary.where(F.col("dim") == d).select(F.col("code").alias("_code"), F.col("value").cast(self.kinds[d]).alias(d))
                df = df.withColumn("_code", code).join(own, "_code", "left").drop("_code")
                continue
            df = df.withColumn(d, self.value_of(d, code))
        return df.drop(column)

    def value_of(self, dim: str, code):
        """The value of a code column; null for code 0 and for ALL."""
        kind = self.kinds[dim]
        if self.held is None:
            return F.when(code > 0, (code - 1).cast(kind))
        values = self.held.get(dim, [])
        listed = F.array(*[F.lit(v) for v in values]) if len(values) <= INLINE_VALUES else F.from_json(F.lit(json.dumps(values)), "array<string>")
        return F.when(code > 0, F.try_element_at(listed.cast("array<string>"), code)).cast(kind)

    def merge_base(self, query: CubeQuery) -> DataFrame:
        """Tids that the pins leave."""
        plan, cells = self._planned({0: CubeQuery(query.pins)})
        return ans.local_base(cells, plan, {0: []}, True, self.tombstones).select("tid")

    def local_base(self, query: CubeQuery) -> DataFrame:
        """tid and the explored values of every tuple that the pins leave."""
        return self.decoded(self._local({0: query}, True, "inverted"), query.explore).drop("qid")

    def explain(self, query: CubeQuery) -> DataFrame:
        """Role, fragment, mask, cells, tids and pages of everything that a query fetches."""
        plans, cells = self._planned({0: query})
        plan = plans[0]
        rows = [("pin", f, m, k) for f, m, ks in plan.pins for k in ks] + [("explore", f, m, None) for f, m, _ in plan.explores]
        named = F.broadcast(self.spark.createDataFrame(rows, "role string, frag int, mask int, key2 long"))
        stats = self.stats() if cells is self.cells else cell_stats(cells if self.tombstones is None else without(cells, self.tombstones))
        met = stats.join(named, ["frag", "mask"]).where(F.col("key2").isNull() | (F.col("key2") == F.col("key")))
        return met.groupBy("role", "frag", "mask").agg(F.count("*").alias("cells"), F.sum("n").alias("tids"), F.sum("pages").alias("pages"))

    def storage_report(self) -> DataFrame:
        return storage(self.live_cells())

    # ----------------------------------------------------------- maintenance

    def insert(self, df: DataFrame, key: str | None = None) -> HighDimCube:
        """New tuples; new values get the next codes.  A tid that was deleted may come again."""
        if self.dictionary is not None:
            raise ValueError("the values of this cube are not held: rebuild")
        if "tid" not in df.columns:
            df = assign_tids(df, key)
        dims, held = self.layout.dims, self.held
        size = self.layout.cardinality
        if held is not None:
            fresh = held_dictionary(build_dictionary(df, dims))
            held = {d: [*held.get(d, []), *(v for v in fresh.get(d, []) if v not in set(held.get(d, [])))] for d in dims}
            size = tuple(len(held[d]) for d in dims)
            full = [d for d, s, c in zip(dims, size, self.layout.capacity or self.layout.cardinality, strict=True) if s.bit_length() > c.bit_length()]
            if full:
                raise ValueError(f"keys have no room for more values of {full}: rebuild")
            coded = encode(df, dims, held)
        else:
            coded = df.select("tid", F.array(*[F.coalesce(F.col(d).cast("int") + 1, F.lit(0)) for d in dims]).alias("codes"))
        layout = replace(self.layout, cardinality=size)
        old, dead = self.cells, self.tombstones
        if dead is not None:
            # What was deleted in the blocks of new tuples goes now, since the new ones must not be masked.
            met = df.select(block_of(F.col("tid")).alias("block")).distinct()
            old = without(old, dead.join(met, "block", "left_semi"))
            dead = dead.join(met, "block", "left_anti")
        cells = old.unionByName(build_cells(coded, layout))
        array = None
        if self.measures is not None:
            array = self.measures.unionByName(build_measures(df, [c for c in self.measures.columns if c not in ("tid", "block")]))
        return replace(self, layout=layout, held=held, cells=cells, tombstones=dead, coded=None if self.coded is None else self.coded.unionByName(coded), measures=array, _stats=None)

    def delete(self, gone: DataFrame) -> HighDimCube:
        """Tuples whose tid is in gone (tid); lists are masked when read, compact() rewrites them."""
        fresh = gone.select(block_of(F.col("tid")).alias("block"), F.col("tid")).groupBy("block").agg(F.bitmap_construct_agg(F.bitmap_bit_position("tid")).alias("payload"))
        fresh = fresh.select("block", F.lit(1).cast("tinyint").alias("form"), "payload")
        if self.tombstones is not None:
            both = self.tombstones.unionByName(fresh).groupBy("block").agg(F.bitmap_or_agg("payload").alias("payload"))
            fresh = both.select("block", F.lit(1).cast("tinyint").alias("form"), "payload")
        coded = None if self.coded is None else self.coded.join(gone, "tid", "left_anti")
        array = None if self.measures is None else self.measures.join(gone, "tid", "left_anti")
        return replace(self, tombstones=fresh, coded=coded, measures=array, _stats=None)

    def compact(self) -> HighDimCube:
        """One row per cell and block, without deleted tids: as a rebuilt store has it."""
        live = self.live_cells()

        def merge(table: pa.Table) -> pa.Table:
            rows = table.to_pylist()
            by: dict[tuple, list] = {}
            for r in rows:
                by.setdefault((r["frag"], r["mask"], r["key"]), []).append(r)
            out = []
            for group in by.values():
                r = group[0]
                if len(group) > 1:
                    offs = np.unique(np.concatenate([unpack(g["form"], g["payload"]) for g in group]))
                    form, payload = pack(offs)
                    r = r | {"n": len(offs), "form": form, "payload": payload}
                out.append(r)
            return pa.Table.from_pylist(out, schema=table.schema)

        # By block: all rows of a block's cells are a bounded group.
        return replace(self, cells=live.select(*NAMES).groupBy("block").applyInArrow(merge, CELLS), tombstones=None, _stats=None)

    def add_dimensions(self, df: DataFrame, dims, width: int = 3, key: str | None = None) -> HighDimCube:
        """New columns of the same tuples, as fragments of their own; nothing stored is read."""
        if "tid" not in df.columns:
            df = assign_tids(df, key)
        dims = tuple(dims)
        held = held_dictionary(build_dictionary(df, dims))
        size = tuple(len(held.get(d, [])) for d in dims)
        part = Layout(dims, size, group_consecutive(dims, width), tuple(2 * s + 2 for s in size))
        coded = encode(df, dims, held)
        shift = len(self.layout.plan.groups)
        cells = self.cells.unionByName(build_cells(coded, part).withColumn("frag", F.col("frag") + shift))
        layout = self._wider(dims, size, FragmentPlan((*self.layout.plan.groups, *part.plan.groups)))
        kinds = self.kinds | {d: df.schema[d].dataType.simpleString() for d in dims}
        return replace(self, layout=layout, held=(self.held or {}) | held, cells=cells, kinds=kinds, coded=self._joined(coded), _stats=None)

    def extend_fragment(self, frag: int, df: DataFrame, dim: str, key: str | None = None) -> HighDimCube:
        """A new column within a fragment: every old cell, and the empty group-by, meets the new postings."""
        if "tid" not in df.columns:
            df = assign_tids(df, key)
        held = held_dictionary(build_dictionary(df, [dim]))
        size = (len(held.get(dim, [])),)
        single = Layout((dim,), size, FragmentPlan(((dim,),)), (2 * size[0] + 2,))
        coded = encode(df, [dim], held)
        group = self.layout.plan.groups[frag]
        bit, bits = len(group), single.bits(dim)
        fresh = build_cells(coded, single)
        alone = fresh.withColumn("frag", F.lit(frag)).withColumn("mask", F.lit(1 << bit))
        new = fresh.select("block", F.col("key").alias("code"), F.col("form").alias("form2"), F.col("payload").alias("payload2"))
        met = self.cells.where(F.col("frag") == frag).join(new, "block").select(
            "frag", F.expr(f"mask | {1 << bit}").alias("mask"), F.expr(f"shiftleft(key, {bits}) | code").alias("key"), F.concat("codes", F.array(F.col("code").cast("int"))).alias("codes"), "block", "form", "payload", "form2", "payload2"
        )
        groups = list(self.layout.plan.groups)
        groups[frag] = (*group, dim)
        layout = self._wider((dim,), size, FragmentPlan(tuple(groups)))
        layout.check()
        cells = self.cells.unionByName(alone).unionByName(intersect_pairs(met))
        return replace(self, layout=layout, held=(self.held or {}) | held, cells=cells, kinds=self.kinds | {dim: df.schema[dim].dataType.simpleString()}, coded=self._joined(coded), _stats=None)

    def drop_dimensions(self, gone) -> HighDimCube:
        """Cuboids that group a dropped dimension go, all others stay as they are."""
        gone = set(gone)
        moves, groups = [], []
        for f, group in enumerate(self.layout.plan.groups):
            kept = tuple(d for d in group if d not in gone)
            if not kept:
                continue
            for mask in range(1, 1 << len(group)):
                dims = self.layout.plan.dims_of(f, mask)
                if not gone & set(dims):
                    moves.append((f, mask, len(groups), sum(1 << kept.index(d) for d in dims)))
            groups.append(kept)
        named = F.broadcast(self.spark.createDataFrame(moves, "frag int, mask int, frag2 int, mask2 int"))
        cells = self.cells.join(named, ["frag", "mask"]).select(F.col("frag2").alias("frag"), F.col("mask2").alias("mask"), *NAMES[2:])
        keep = [i for i, d in enumerate(self.layout.dims) if d not in gone]
        pick = lambda xs: tuple(xs[i] for i in keep) if xs else ()
        layout = Layout(pick(self.layout.dims), pick(self.layout.cardinality), FragmentPlan(tuple(groups)), pick(self.layout.capacity))
        coded = None if self.coded is None else self.coded.select("tid", F.array(*[F.col("codes")[i] for i in keep]).alias("codes"))
        return replace(self, layout=layout, cells=cells, coded=coded, _stats=None)

    def _wider(self, dims, size, plan: FragmentPlan) -> Layout:
        old = self.layout
        return Layout((*old.dims, *dims), (*old.cardinality, *size), plan, (*(old.capacity or old.cardinality), *(2 * s + 2 for s in size)))

    def _joined(self, coded: DataFrame) -> DataFrame | None:
        if self.coded is None:
            return None
        return self.coded.join(coded.withColumnRenamed("codes", "_new"), "tid").select("tid", F.concat("codes", "_new").alias("codes"))

    # ------------------------------------------------------------------ store

    def save(self, path: str, files: int = 8) -> None:
        """Cells partitioned by cuboid and sorted by key; measures by tid; the layout beside them."""
        spread = self.compact().cells.repartitionByRange(files, "frag", "mask", "key", "block").sortWithinPartitions("frag", "mask", "key", "block")
        spread.write.partitionBy("frag", "mask").mode("overwrite").parquet(f"{path}/cells")
        if self.measures is not None:
            self.measures.repartitionByRange(files, "tid").sortWithinPartitions("tid").write.mode("overwrite").parquet(f"{path}/measures")
        if self.coded is not None:
            self.coded.repartitionByRange(files, "tid").sortWithinPartitions("tid").write.mode("overwrite").parquet(f"{path}/coded")
        if self.dictionary is not None:
            self.dictionary.write.mode("overwrite").parquet(f"{path}/dictionary")
        spec = {"large": self.dictionary is not None, "dims": self.layout.dims, "cardinality": self.layout.cardinality, "capacity": self.layout.capacity, "groups": self.layout.plan.groups, "held": self.held, "kinds": self.kinds, "measures": self.measures is not None, "coded": self.coded is not None}
        self.spark.createDataFrame([(json.dumps(spec),)], "spec string").coalesce(1).write.mode("overwrite").text(f"{path}/spec")

    @classmethod
    def load(cls, spark: SparkSession, path: str) -> HighDimCube:
        spec = json.loads(spark.read.text(f"{path}/spec").first()[0])
        layout = Layout(tuple(spec["dims"]), tuple(spec["cardinality"]), FragmentPlan(tuple(map(tuple, spec["groups"]))), tuple(spec["capacity"]))
        read = lambda name: spark.read.parquet(f"{path}/{name}")
        return cls(spark, layout, read("cells").select(*NAMES), spec["held"], spec["kinds"], read("coded") if spec["coded"] else None, read("measures") if spec["measures"] else None, dictionary=read("dictionary") if spec.get("large") else None)


def without(cells: DataFrame, tombstones: DataFrame) -> DataFrame:
    """cells less the tids of tombstones (block, form, payload); empty ones go."""
    dead = tombstones.select("block", F.col("form").alias("form2"), F.col("payload").alias("payload2"))

    def run(batches):
        for b in batches:
            keep, sizes, forms, lists = [], [], [], []
            for n, f, p, f2, p2 in zip(*(b.column(c).to_pylist() for c in ("n", "form", "payload", "form2", "payload2")), strict=True):
                if p2 is not None:
                    offs = unpack(f, p)
                    gone = np.unpackbits(as_bits(f2, p2), bitorder="little")
                    offs = offs[gone[offs] == 0]
                    n = len(offs)
                    f, p = pack(offs)
                keep.append(n > 0)
                if n:
                    sizes.append(n)
                    forms.append(f)
                    lists.append(p)
            front = pa.RecordBatch.from_arrays([b.column(c) for c in NAMES[:5]], NAMES[:5]).filter(pa.array(keep, pa.bool_()))
            yield pa.RecordBatch.from_arrays([*front.columns, pa.array(sizes, pa.int32()), pa.array(forms, pa.int8()), pa.array(lists, pa.binary())], NAMES)

    return cells.join(dead, "block", "left").select(*NAMES, "form2", "payload2").mapInArrow(run, CELLS)


__all__ = ["HighDimCube", "without", "tids", "BLOCK", "offset_of"]
