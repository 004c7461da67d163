"""The tid -> measure array, and what can be computed from it."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.lists import block_of

#: Kinds whose parts merge across blocks; the others need the tids themselves.
ALGEBRAIC = ("count", "sum", "avg", "min", "max", "var_pop", "var_samp", "stddev_pop", "stddev_samp", "weighted_avg")
HOLISTIC = ("count_distinct", "median", "percentile", "approx_count_distinct")


@dataclass(frozen=True)
class Measure:
    """`kind` of the column `of`; weighted_avg divides the sum of `of` by that of `by`."""

    kind: str
    of: str | None = None
    by: str | float | None = None
    name: str | None = None

    @classmethod
    def parse(cls, text: str) -> Measure:
        kind, _, rest = text.partition("(")
        args = [a.strip() for a in rest.rstrip(")").split(",") if a.strip()]
        if kind not in ALGEBRAIC + HOLISTIC or kind != "count" and not args:
            raise ValueError(f"unknown measure {text}")
        return cls(kind, *args)

    @property
    def alias(self) -> str:
        if self.name:
            return self.name
        if self.kind == "count":
            return "n"
        return "_".join(str(p).replace(".", "_") for p in (self.kind, self.of, self.by) if p is not None)

    def column(self) -> Column:
        """Over rows of tuples."""
        k, x = self.kind, F.col(self.of) if self.of else None
        if k == "count":
            return F.count("*").alias(self.alias)
        exact = x.cast("long")
        n, s = F.count(x), F.sum(exact)
        if k == "sum":
            out = s
        elif k == "avg":
            out = s.cast("double") / n
        elif k == "weighted_avg":
            out = s.cast("double") / F.sum(F.col(self.by).cast("long"))
        elif k in ("min", "max"):
            out = getattr(F, k)(exact)
        elif k.startswith(("var", "stddev")):
            # From exact sums, so that no order of adding matters.
            wide = exact.cast("decimal(19,0)")
            spread = (n * F.sum(wide * wide) - s.cast("decimal(19,0)") * s).cast("double")
            out = spread / (n.cast("double") * (n if k.endswith("pop") else F.nullif(n - 1, F.lit(0))))
            out = F.sqrt(out) if k.startswith("stddev") else out
        elif k == "count_distinct":
            out = F.count_distinct(x)
        elif k == "approx_count_distinct":
            out = F.approx_count_distinct(x)
        else:
            out = F.expr(f"percentile({self.of}, {0.5 if k == 'median' else float(self.by)})")
        return out.alias(self.alias)


def build_measures(df: DataFrame, columns) -> DataFrame:
    """tid, block and the measure columns."""
    return df.select("tid", block_of(F.col("tid")).alias("block"), *columns)
