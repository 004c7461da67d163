"""A batch source of skewed codes, made where they are read; options first and last bound its tids.

over() gives the same codes to the tuples of a table.
"""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

from .fixtures import code_rows, synth

STEP = 10_000


class Span(InputPartition):
    def __init__(self, low: int, high: int):
        super().__init__((low, high))
        self.low, self.high = low, high


class CodesReader(DataSourceReader):
    def __init__(self, options):
        self.tuples, self.dims, self.cardinality = (int(options.get(k, d)) for k, d in (("tuples", 1000), ("dims", 4), ("cardinality", 10)))
        self.skew = float(options.get("skew", 0))
        self.low, self.high = int(options.get("first", 1)), min(int(options.get("last", self.tuples)), self.tuples)

    def partitions(self):
        return [Span(a, min(a + STEP - 1, self.high)) for a in range(self.low, self.high + 1, STEP)]

    def read(self, span):
        tids = np.arange(span.low, span.high + 1) if span else np.empty(0, np.int64)
        for tid, codes in zip(tids.tolist(), code_rows(tids, self.dims, self.cardinality, self.skew).tolist(), strict=True):
            yield (tid, *codes)


class CodesSource(DataSource):
    @classmethod
    def name(cls):
        return "skewed_codes"

    def schema(self):
        return "tid long, " + ", ".join(f"s{j} int" for j in range(int(self.options.get("dims", 4))))

    def reader(self, schema):
        return CodesReader(self.options)


def read(spark: SparkSession, **options) -> DataFrame:
    spark.dataSource.register(CodesSource)
    out = spark.read.format("skewed_codes")
    for k, v in options.items():
        out = out.option(k, str(v))
    return out.load()


def over(rows: DataFrame, dims: int, cardinality: int, skew: float) -> DataFrame:
    """The source's rows for the tids of a table (tid)."""
    coded = synth(rows, F.col("tid"), dims, cardinality, skew)
    return coded.select("tid", *[(F.col("codes")[j] - 1).alias(f"s{j}") for j in range(dims)])
