"""Keeping a store up to date from streams, and windowed counts over event time.

A store folder holds one sub-folder per batch of cells, written under the
batch's number: replaying a batch overwrites what it wrote, so every batch
counts once.
"""

from __future__ import annotations

from dataclasses import replace

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.lists import block_of, pack, unpack
from ..operators.build import CELLS
from ..operators.cube import NAMES, HighDimCube
from ..operators.measures import build_measures


class StreamedCube:
    """A base cube and the batches that streams have added or deleted since.

    Within a batch deletes come before inserts; a tid that is inserted again
    replaces what was inserted before.  Values that the base lacks get the next
    codes, batch by batch, for good.
    """

    def __init__(self, base: HighDimCube, path: str):
        self.base, self.path = base, path

    def _batches(self) -> list[int]:
        jvm, context = self.base.spark.sparkContext._jvm, self.base.spark.sparkContext
        root = jvm.org.apache.hadoop.fs.Path(self.path)
        files = root.getFileSystem(context._jsc.hadoopConfiguration())
        if not files.exists(root):
            return []
        names = [s.getPath().getName() for s in files.listStatus(root)]
        return sorted(int(n.partition("=")[2]) for n in names if n.startswith("batch="))

    def _known(self, batches: list[int]) -> HighDimCube:
        """The base with the values that these batches brought."""
        if self.base.held is None or not batches:
            return self.base
        values = self.base.spark.read.option("basePath", self.path).parquet(*[f"{self.path}/batch={b}/values" for b in batches])
        held = {d: list(v) for d, v in self.base.held.items()}
        for r in sorted(values.collect(), key=lambda r: (r["dim"], r["code"])):
            held.setdefault(r["dim"], []).append(r["value"])
        size = tuple(len(held.get(d, [])) for d in self.base.layout.dims)
        return replace(self.base, held=held, layout=replace(self.base.layout, cardinality=size))

    def apply(self, rows: DataFrame, batch_id: int) -> None:
        """One micro-batch: rows with tid, the dimensions, the measures and op ('insert' or 'delete')."""
        rows = rows.persist()
        known = self._known([b for b in self._batches() if b < batch_id])
        new = rows.where("op = 'insert'").dropDuplicates(["tid"])
        grown = replace(known, cells=known.cells.limit(0), coded=None, measures=None, tombstones=None).insert(new.drop("op"))
        folder = f"{self.path}/batch={batch_id}"
        fresh = [(d, c, v) for d, vs in (grown.held or {}).items() for c, v in enumerate(vs, 1) if c > len(known.held.get(d, []))]
        self.base.spark.createDataFrame(fresh, "dim string, code int, value string").coalesce(1).write.mode("overwrite").parquet(f"{folder}/values")
        grown.cells.write.mode("overwrite").parquet(f"{folder}/cells")
        columns = [] if self.base.measures is None else [c for c in self.base.measures.columns if c not in ("tid", "block")]
        build_measures(new, columns).write.mode("overwrite").parquet(f"{folder}/measures")
        rows.select("tid").distinct().write.mode("overwrite").parquet(f"{folder}/touched")
        rows.unpersist()

    def current(self) -> HighDimCube:
        """The cube after all batches: of every tuple what its last batch left."""
        batches = self._batches()
        if not batches:
            return self.base
        known = self._known(batches)
        get = lambda kind: self.base.spark.read.option("basePath", self.path).parquet(*[f"{self.path}/batch={b}/{kind}" for b in batches])
        # A tuple's last batch: older versions of it are dead.
        last = get("touched").groupBy("tid").agg(F.max("batch").cast("long").alias("last"))
        dead = last.groupBy(block_of(F.col("tid")).alias("block"), "last").agg(F.bitmap_construct_agg(F.bitmap_bit_position("tid")).alias("payload"))
        old = self.base.live_cells().select(*NAMES, F.lit(-1).cast("long").alias("batch"))
        cells = old.unionByName(get("cells").select(*NAMES, F.col("batch").cast("long").alias("batch")))
        array = self.base.measures
        if array is not None:
            both = array.withColumn("batch", F.lit(-1).cast("long")).unionByName(get("measures").select(*array.columns, F.col("batch").cast("long").alias("batch")))
            array = both.join(last, "tid", "left").where("last is null or batch >= last").select(*array.columns)
        return replace(known, cells=without_older(cells, dead), tombstones=None, coded=None, measures=array, _stats=None)


def without_older(cells: DataFrame, dead: DataFrame) -> DataFrame:
    """cells (with their batch) less the tids that a later batch touched: dead has block, last (that batch) and a bitmap."""
    marks = dead.groupBy("block").agg(F.collect_list(F.struct("last", "payload")).alias("marks"))
    later = F.filter("marks", lambda m: m["last"] > F.col("batch"))
    met = cells.join(marks, "block", "left").select(*NAMES, F.transform(later, lambda m: m["payload"]).alias("masks"))

    def run(batches):
        for b in batches:
            rows = b.to_pylist()
            out = []
            for r in rows:
                masks = r.pop("masks")
                if masks:
                    gone = np.bitwise_or.reduce([np.frombuffer(m, np.uint8) for m in masks])
                    offs = unpack(r["form"], r["payload"])
                    offs = offs[np.unpackbits(gone, bitorder="little")[offs] == 0]
                    if not len(offs):
                        continue
                    form, payload = pack(offs)
                    r |= {"n": len(offs), "form": form, "payload": payload}
                out.append(r)
            yield pa.RecordBatch.from_pylist(out, schema=pa.schema([b.schema.field(c) for c in NAMES]))

    return met.mapInArrow(run, CELLS)


def maintain_stream(feed: DataFrame, store: StreamedCube, checkpoint: str):
    """Start the query that applies a stream of inserts and deletes; an error if keys have no room for more values."""
    return feed.writeStream.foreachBatch(store.apply).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def event_feed(spark: SparkSession, folder: str, schema, files: int = 1) -> DataFrame:
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", files).parquet(folder)


def windowed_counts(events: DataFrame, width: str, slide: str | None = None, late: str = "1 day") -> DataFrame:
    """Counts per event-time window and type; rows later than the watermark are dropped."""
    ts = F.col("ts").cast("timestamp")
    stream = events.withColumn("ts", ts).withWatermark("ts", late)
    window = F.window("ts", width, slide) if slide else F.window("ts", width)
    return stream.groupBy(window.alias("w"), "event_type").agg(F.count("*").alias("n")).select(F.col("w.start").alias("start"), "event_type", "n")


def session_counts(events: DataFrame, gap: str, late: str = "1 day") -> DataFrame:
    stream = events.withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", late)
    return stream.groupBy("user_id", F.session_window("ts", gap).alias("w")).agg(F.count("*").alias("n")).select("user_id", F.col("w.start").alias("start"), "n")


def without_duplicates(events: DataFrame, late: str = "1 day") -> DataFrame:
    """Each event_id once within the watermark."""
    return events.withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", late).dropDuplicatesWithinWatermark(["event_id"])


__all__ = ["StreamedCube", "maintain_stream", "event_feed", "windowed_counts", "session_counts", "without_duplicates"]
