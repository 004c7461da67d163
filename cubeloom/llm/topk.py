"""Exact top-k by inner product, with vectors in order of their length.

Vectors are rotated onto the singular directions of all vectors, so that a few
leading coordinates hold most of a product.  The longest vectors of all give
every query a first k-th score.  Vectors are dealt by length into bands, and a
band meets only those blocks of queries whose k-th scores its lengths can reach.
There vectors come by descending length: a query is finished once its length
times the next vectors' cannot reach its k-th score, and a pair is dropped when
its partial sum plus the product of both residual lengths (Cauchy-Schwarz)
cannot, after more and more coordinates.  Pairs that are left after all get
their exact integer score.
"""

from __future__ import annotations

import math

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from .common import Workspace

K = 5
#: Coordinates after which pairs are first tested; then after twice as many, and so on.
LEADING = 16
#: Vectors that meet a block of queries in one task, about, and those that are scored at once.
BAND_ROWS, STEP = 32_768, 512
#: Queries of a block, about.
QUERY_BLOCK = 8_192
#: Longest vectors that give the first k-th scores; they are sent to every task.
SEEDS = 1_024
#: Bands of lengths for each doubling.
BANDS_PER_OCTAVE = 4
#: Share of a tile's pairs below which they are gathered one by one.
SPARSE = 1 / 16


def integer_vectors(table: DataFrame, vec_id: str = "vec_id", vector: str = "embedding") -> DataFrame:
    """vec_id, v (floor(256 x)); rows without an id, or whose vector is null or holds null or non-finite components, go."""
    x = F.col(vector)
    fine = F.forall(x, lambda c: c.isNotNull() & ~F.isnan(c.cast("double")) & (F.abs(c.cast("double")) < F.lit(float("inf"))))
    rows = table.where(F.col(vec_id).isNotNull() & x.isNotNull() & F.coalesce(fine, F.lit(False)))
    return rows.select(F.col(vec_id).cast("long").alias("vec_id"), F.transform(x, lambda c: F.floor(c.cast("double") * 256).cast("long")).alias("v"))


def matrix(column: pa.Array, width: int) -> np.ndarray:
    """Vectors as rows, shorter ones ended with zeros."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    size = pc.list_value_length(column).to_numpy(zero_copy_only=False).astype(np.int64)
    out = np.zeros((len(column), width), dtype=np.int64)
    out[np.arange(width) < size[:, None]] = column.flatten().to_numpy(zero_copy_only=False)
    return out


def rotation(vectors: DataFrame, width: int) -> np.ndarray:
    """Singular directions, strongest first, from the products of all vectors' components."""

    def products(batches):
        total = np.zeros((width, width))
        for batch in batches:
            v = matrix(batch.column(0), width).astype(np.float64)
            total += v.T @ v
        i, j = np.divmod(np.arange(width * width), width)
        yield pa.RecordBatch.from_pydict({"i": pa.array(i, pa.int32()), "j": pa.array(j, pa.int32()), "s": pa.array(total.ravel())})

    gram = np.zeros((width, width))
    for r in vectors.select("v").mapInArrow(products, "i int, j int, s double").groupBy("i", "j").agg(F.sum("s").alias("s")).collect():
        gram[r["i"], r["j"]] = r["s"]
    return np.linalg.svd(gram)[0] if width else gram


class Scorer:
    """Best k of what a worker has seen, for a block of queries; kth are scores that each query's k-th best has at least."""

    def __init__(self, ids: np.ndarray, queries: np.ndarray, turn: np.ndarray, k: int, kth: np.ndarray | None = None):
        self.ids, self.queries, self.turn, self.k = ids, queries, turn, k
        width = queries.shape[1]
        self.cuts = [0]
        while self.cuts[-1] < width:
            self.cuts.append(min(width, max(LEADING, 2 * self.cuts[-1])))
        values = queries.astype(np.float64)
        self.length = np.linalg.norm(values, axis=1)
        self.turned = values @ turn
        self.rest = [np.linalg.norm(self.turned[:, c:], axis=1) for c in self.cuts]
        self.kth = np.full(len(ids), -np.inf) if kth is None else kth.astype(np.float64)
        self.found = np.empty((0, 3), dtype=np.int64)  # query's row, score, vec_id
        #: Products of full width that were computed.
        self.tested = 0

    def add(self, ids: np.ndarray, vectors: np.ndarray) -> None:
        length = np.linalg.norm(vectors.astype(np.float64), axis=1)
        order = np.lexsort((ids, -length))
        ids, vectors, length = ids[order], vectors[order], length[order]
        for s in range(0, len(ids), STEP):
            slack = 1e-6 * (1 + self.length * length[s])
            live = np.flatnonzero(self.length * length[s] + slack >= self.kth)
            if not len(live):
                break
            part = slice(s, s + STEP)
            q, v = self._survivors(live, vectors[part], slack)
            other = self.ids[q] != ids[part][v]
            q, v = q[other], v[other]
            if len(q):
                # In longs, so that no digit is lost.
                score = np.einsum("ij,ij->i", self.queries[q], vectors[part][v])
                best = score >= self.kth[q]
                self._keep(q[best], score[best], ids[part][v[best]])

    def _survivors(self, live: np.ndarray, vectors: np.ndarray, slack: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Rows of queries and vectors of all pairs that no partial sum rules out."""
        turned = vectors.astype(np.float64) @ self.turn
        bar = (self.kth - slack)[live]
        cols = np.arange(len(vectors))
        total = np.zeros((len(live), len(cols)))
        for stage, (low, high) in enumerate(zip(self.cuts, self.cuts[1:], strict=False), 1):
            last = high == self.cuts[-1]
            total += self.turned[live, low:high] @ turned[cols, low:high].T
            if last:
                self.tested += total.size
            rest = np.linalg.norm(turned[cols, high:], axis=1)
            may = total + self.rest[stage][live][:, None] * rest[None, :] >= bar[:, None]
            if last:
                break
            if may.mean() < SPARSE:
                i, j = np.nonzero(may)
                self.tested += len(i)
                got = total[i, j] + np.einsum("ij,ij->i", self.turned[live[i], high:], turned[cols[j], high:])
                fine = got >= bar[i]
                return live[i[fine]], cols[j[fine]]
            rows, some = may.any(axis=1), may.any(axis=0)
            live, bar, cols, total = live[rows], bar[rows], cols[some], total[np.ix_(rows, some)]
        else:  # vectors without components
            may = total >= bar[:, None]
        i, j = np.nonzero(may)
        return live[i], cols[j]

    def _keep(self, q: np.ndarray, score: np.ndarray, vec_id: np.ndarray) -> None:
        both = np.vstack([self.found, np.column_stack([q, score, vec_id])])
        both = both[np.lexsort((both[:, 2], -both[:, 1], both[:, 0]))]
        first = np.searchsorted(both[:, 0], both[:, 0])
        place = np.arange(len(both)) - first
        self.found = both[place < self.k]
        full = both[place == self.k - 1]
        self.kth[full[:, 0]] = np.maximum(self.kth[full[:, 0]], full[:, 1])

    @property
    def best(self) -> list[list[tuple[int, int]]]:
        """(-score, vec_id) of every query, in order."""
        out: list[list[tuple[int, int]]] = [[] for _ in self.ids]
        for q, score, vec_id in self.found.tolist():
            out[q].append((-score, vec_id))
        return out

    def rows(self) -> pa.Table:
        cols = (self.ids[self.found[:, 0]], self.found[:, 1], self.found[:, 2])
        return pa.table([pa.array(c, pa.int64()) for c in cols], ["query_id", "score", "vec_id"])


def exact_top_k(spark: SparkSession, vectors: DataFrame, queries: DataFrame, k: int = K, query_block: int = QUERY_BLOCK) -> DataFrame:
    """query_id, rank, vec_id, score: each query's k highest integer inner products among all vectors of another id.

    vectors and queries have vec_id and v (array<long>).  Ties go to the smaller
    vec_id; with fewer vectors all come.  A vector that ends early counts as
    ended with zeros.  Rows of a vector id that repeat are candidates each; of a
    query id that repeats, the smallest vector is the query.  No vectors or
    queries give an empty result.
    """
    empty = spark.sql("SELECT cast(0 AS long) query_id, 0 rank, cast(0 AS long) vec_id, cast(0 AS long) score WHERE false")
    work = Workspace(spark, "topk")
    length = F.sqrt(F.aggregate("v", F.lit(0.0), lambda a, x: a + x.cast("double") * x.cast("double")))
    level = F.floor(F.log2(F.col("length") + 1) * BANDS_PER_OCTAVE).cast("int")
    held = work.keep(vectors.select("vec_id", "v", length.alias("length")).withColumn("level", level))
    # At most 64 doublings: a bounded table.
    levels = held.groupBy("level").agg(F.count("*").alias("n"), F.max("length").alias("top"), F.max(F.size("v")).alias("width")).collect()
    asked = work.keep(queries.groupBy("vec_id").agg(F.min("v").alias("v")).withColumn("length", length))
    n, width = asked.agg(F.count("*"), F.max(F.size("v"))).first()
    if not n or not levels:
        return empty
    width = max(width, *(r["width"] for r in levels))
    turn = rotation(held, width)
    longest = held.orderBy(F.desc("length"), "vec_id").limit(SEEDS).select("vec_id", "v").toArrow()
    sent = spark.sparkContext.broadcast((longest.column("vec_id").to_numpy(), matrix(longest.column("v"), width), turn))
    blocks = math.ceil(n / query_block)

    def first_scores(batches):
        ids, seeds, turn = sent.value
        for batch in batches:
            scorer = Scorer(batch.column(0).to_numpy(), matrix(batch.column(1), width), turn, k)
            scorer.add(ids, seeds)
            yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(scorer.kth)], ["vec_id", "v", "length", "kth"])

    asked = asked.select("vec_id", "v", "length").mapInArrow(first_scores, "vec_id long, v array<long>, length double, kth double")
    # Shorter vectors cannot reach the k-th score.
    need = F.when(F.col("kth") > 0, F.col("kth") / F.col("length") * (1 - 1e-9)).otherwise(F.lit(0.0))
    asked = work.keep(asked.select("vec_id", "v", "kth", need.alias("need"), F.pmod(F.xxhash64("vec_id"), F.lit(blocks)).alias("block")))
    bands = F.array(*[F.struct(F.lit(r["level"]).alias("level"), F.lit(r["top"]).alias("top"), F.lit(math.ceil(r["n"] / BAND_ROWS)).alias("parts")) for r in levels])
    reached = F.explode(F.filter(bands, lambda b: b["top"] >= F.col("need"))).alias("b")
    met = asked.groupBy("block").agg(F.min("need").alias("need")).select("block", reached).select("block", "b.level", "b.parts")
    part = F.pmod(F.xxhash64("vec_id"), F.col("parts")).cast("int")
    right = held.join(met, "level").select(F.col("block").alias("their_block"), F.col("level").alias("their_level"), part.alias("their_part"), "vec_id", "v")
    left = asked.select("block", "vec_id", "v", "kth", reached).select("block", "b.level", F.explode(F.sequence(F.lit(0), F.col("b.parts") - 1)).alias("part"), "vec_id", "v", "kth")

    def score(mine: pa.Table, theirs: pa.Table) -> pa.Table:
        scorer = Scorer(mine.column("vec_id").to_numpy(), matrix(mine.column("v"), width), sent.value[2], k, mine.column("kth").to_numpy().copy())
        scorer.add(theirs.column("vec_id").to_numpy(), matrix(theirs.column("v"), width))
        return scorer.rows()

    mine, theirs = left.groupBy("block", "level", "part"), right.groupBy("their_block", "their_level", "their_part")
    found = mine.cogroup(theirs).applyInArrow(score, "query_id long, score long, vec_id long")
    rank = F.row_number().over(W.partitionBy("query_id").orderBy(F.desc("score"), "vec_id"))
    return found.withColumn("rank", rank).where(F.col("rank") <= k).select("query_id", "rank", "vec_id", "score")
