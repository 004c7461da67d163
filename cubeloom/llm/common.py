"""Small helpers shared by the operators of this subpackage."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share; one of our own only where the session names none."""
    folder = spark.conf.get("spark.checkpoint.dir", None)
    if not folder:
        folder = spark.sparkContext.getCheckpointDir()
    if not folder:
        folder = tempfile.mkdtemp(prefix="cubeloom-")
        spark.sparkContext.setCheckpointDir(folder)
    return folder


class Workspace:
    """Parquet tables in the shared folder that cut lineage and survive the loss of executors."""

    def __init__(self, spark: SparkSession, label: str):
        self.spark = spark
        self.root = f"{shared_dir(spark).rstrip('/')}/{label}-{uuid.uuid4().hex}"
        self._paths: list[str] = []

    def keep(self, df: DataFrame) -> DataFrame:
        """Write df, return it as read back; its path is df.cubeloom_path for drop()."""
        path = f"{self.root}/t{len(self._paths) + 1}"
        self._paths.append(path)
        schema = df.schema
        df.write.parquet(path)
        out = self.spark.read.schema(schema).parquet(path)
        out.cubeloom_path = path
        return out

    def drop(self, *frames: DataFrame) -> None:
        """Delete tables that no later result reads."""
        self._delete([df.cubeloom_path for df in frames])

    def only(self, *frames: DataFrame) -> None:
        """Delete all tables but these."""
        self._delete(sorted(set(self._paths) - {df.cubeloom_path for df in frames}))

    def _delete(self, paths: list[str]) -> None:
        jvm = self.spark.sparkContext._jvm
        for name in paths:
            path = jvm.org.apache.hadoop.fs.Path(name)
            path.getFileSystem(self.spark.sparkContext._jsc.hadoopConfiguration()).delete(path, True)


def text_or_empty(name: str = "text"):
    return F.coalesce(F.col(name), F.lit(""))


#: Items that a scan takes in one go, and code points of a text's pieces.
GO, PIECE = 256, 512


def scan(items: Column, zero: Column, step) -> Column:
    """The states after each of items, beginning with zero: step(state, item) gives the next one.

    In goes of GO items whose states are put together afterwards, so that no
    array is copied as often as it has items.
    """

    def go(states, k):
        return F.aggregate(F.slice(items, k, F.lit(GO)), F.array(F.element_at(F.element_at(states, -1), -1)), lambda out, item: F.concat(out, F.array(step(F.element_at(out, -1), item))))

    starts = F.when(F.size(items) > 0, F.sequence(F.lit(1), F.size(items), F.lit(GO))).otherwise(F.array().cast("array<int>"))
    goes = F.aggregate(starts, F.array(F.array(zero)), lambda states, k: F.concat(states, F.array(go(states, k))))
    # A go begins with the state before it.
    return F.flatten(F.transform(goes, lambda g: F.slice(g, F.lit(2), F.size(g))))


def pieces_of(text: Column) -> Column:
    """The text in pieces of PIECE code points."""
    return F.regexp_extract_all(text, F.lit(f"(?s).{{1,{PIECE}}}"), F.lit(0))


def stretch(pieces: Column, start: Column, n: Column) -> Column:
    """n code points from start (0: the first) on, without walking there from the text's beginning."""
    first = F.floor(start / PIECE).cast("int")
    several = F.floor((start + n) / PIECE).cast("int") - first + 1
    return F.substring(F.array_join(F.slice(pieces, first + 1, several), ""), start - first * PIECE + 1, n)
