"""Tuple ids and dictionary codes."""

from __future__ import annotations

import tempfile
from functools import reduce

import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

#: Values that a driver-held dictionary may have; beyond, codes come from a join.
HELD_VALUES = 200_000


def assign_tids(df: DataFrame, key: str | None = None) -> DataFrame:
    """Stable tids from 1: the key plus one, or the row's place in its file after the rows of the files before."""
    if key:
        return df.withColumn("tid", F.col(key).cast("long") + 1)
    placed = df.select("*", F.col("_metadata.file_path").alias("_file"), F.col("_metadata.row_index").alias("_row"))
    # One row per file meets in the window, not one per tuple; they are broadcast, since a join by file would send each file's rows to one task.
    files = placed.groupBy("_file").agg((F.max("_row") + 1).alias("_n"))
    before = F.coalesce(F.sum("_n").over(W.orderBy("_file").rowsBetween(W.unboundedPreceding, -1)), F.lit(0))
    return placed.join(F.broadcast(files.select("_file", before.alias("_before"))), "_file").withColumn("tid", F.col("_before") + F.col("_row") + 1).drop("_file", "_row", "_before")


def build_dictionary(df: DataFrame, dims) -> DataFrame:
    """dim, code, value, n: codes from 1 by the rank of the value's text; null has code 0 and no row."""
    return rank_values(count_values(df, dims))


def rank_values(counted: DataFrame) -> DataFrame:
    """dim, code, value, n of counted values (dim, value, n)."""
    return counted.select("dim", F.dense_rank().over(W.partitionBy("dim").orderBy("value")).alias("code"), "value", "n")


def kept(df: DataFrame) -> DataFrame:
    """df, computed once and kept in the folder that the session names for checkpoints."""
    context = df.sparkSession.sparkContext
    if not context.getCheckpointDir():
        folder = df.sparkSession.conf.get("spark.checkpoint.dir", None) or tempfile.mkdtemp(prefix="cubeloom-")
        context.setCheckpointDir(folder)
    return df.checkpoint()


#: Distinct values, about, that a task numbers for a large dictionary.
NUMBERED_VALUES = 100_000


def count_values(df: DataFrame, dims) -> DataFrame:
    """dim, value, n of every value but null."""
    long = df.select(*[F.col(d).cast("string").alias(d) for d in dims]).unpivot([], list(dims), "dim", "value")
    return long.where("value is not null").groupBy("dim", "value").agg(F.count("*").alias("n"))


def number_values(counted: DataFrame) -> tuple[DataFrame, dict[str, int]]:
    """dim, code, value of counted values (dim, value), and how many each dimension has; codes from 1, without gaps.

    A dimension's values are numbered in parts, by a hash, so that no task holds
    them all; codes are in order of the value within a part only.
    """
    sizes = {r["dim"]: r["n"] for r in counted.groupBy("dim").agg(F.count("*").alias("n")).collect()}
    if not sizes:
        return counted.select("dim", F.lit(1).cast("int").alias("code"), "value"), sizes
    parts = F.create_map(*[F.lit(x) for d, n in sizes.items() for x in (d, -(-n // NUMBERED_VALUES))])
    dealt = counted.select("dim", "value", F.pmod(F.xxhash64("value"), parts[F.col("dim")]).cast("int").alias("part"))
    before = F.coalesce(F.sum("own").over(W.partitionBy("dim").orderBy("part").rowsBetween(W.unboundedPreceding, -1)), F.lit(0))
    offsets = dealt.groupBy("dim", "part").agg(F.count("*").alias("own")).select("dim", "part", before.alias("before"))
    placed = dealt.withColumn("place", F.row_number().over(W.partitionBy("dim", "part").orderBy("value")))
    return placed.join(offsets, ["dim", "part"]).select("dim", (F.col("before") + F.col("place")).cast("int").alias("code"), "value"), sizes


def held_dictionary(dictionary: DataFrame) -> dict[str, list[str]]:
    """Values by dimension in order of their codes, on the driver; ValueError if they are too many."""
    rows = dictionary.select("dim", "code", "value").limit(HELD_VALUES + 1).collect()
    if len(rows) > HELD_VALUES:
        raise ValueError(f"more than {HELD_VALUES} dimension values: encode with encode_joined()")
    out: dict[str, list[str]] = {}
    for r in sorted(rows, key=lambda r: r["code"]):
        out.setdefault(r["dim"], []).append(r["value"])
    return out


def encode(df: DataFrame, dims, held: dict[str, list[str]]) -> DataFrame:
    """tid, codes (one per dimension, in their order; 0: null) of df with a held dictionary."""
    dims = list(dims)

    def run(batches):
        sets = {d: pa.array(held.get(d, []), pa.string()) for d in dims}
        for batch in batches:
            cols = [pc.fill_null(pc.add(pc.index_in(batch.column(k + 1), sets[d]), pa.scalar(1, pa.int32())), 0) for k, d in enumerate(dims)]
            flat = pa.array(_interleave([c.to_numpy(zero_copy_only=False) for c in cols]))
            ends = pa.array(range(0, len(flat) + 1, len(dims)), pa.int32())
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.ListArray.from_arrays(ends, flat)], ["tid", "codes"])

    return df.select("tid", *[F.col(d).cast("string").alias(d) for d in dims]).mapInArrow(run, "tid long, codes array<int>")


def _interleave(cols):
    import numpy as np

    return np.column_stack(cols).astype(np.int32).ravel() if cols else np.empty(0, np.int32)


def encode_joined(df: DataFrame, dims, dictionary: DataFrame) -> DataFrame:
    """tid, codes by joins with dictionaries of any size."""
    out = df.select("tid", *[F.col(d).cast("string").alias(d) for d in dims])
    for d in dims:
        part = dictionary.where(F.col("dim") == d).select(F.col("value").alias(d), F.col("code").alias(f"_{d}"))
        out = out.join(part, d, "left")
    return out.select("tid", F.array(*[F.coalesce(F.col(f"_{d}"), F.lit(0)).cast("int") for d in dims]).alias("codes"))


def decode(df: DataFrame, column: str, dim: str, dictionary: DataFrame, to: str | None = None, kind: str = "string") -> DataFrame:
    """df with the value of a code column."""
    part = dictionary.where(F.col("dim") == dim).select(F.col("code").alias(column), F.col("value").alias(f"_{column}"))
    return df.join(part, column, "left").withColumn(to or column, F.col(f"_{column}").cast(kind)).drop(f"_{column}")


def union_all(frames: list[DataFrame]) -> DataFrame:
    return reduce(DataFrame.unionByName, frames)
