"""Conflict-constrained best-fit packing of documents into fixed-size bins.

Open bins are ordered by what is left in them and carry two bitmaps: the
sources and the duplicate clusters that they hold.  A document goes into the
tightest bin that has room and shares neither with it: the search starts at the
smallest residual that suffices and goes on through its successors until one is
compatible; if none is, a new bin opens.
"""

from __future__ import annotations

import math
from bisect import bisect_left, insort

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

CAPACITY = 16_384
#: Documents that are packed together, about.
SHARD_ROWS = 2_048
PACKED = "doc_id long, piece int, bin_id long, start long, length long"


class BestFit:
    """Bins of one shard."""

    def __init__(self, capacity: int):
        self.capacity = capacity
        self.order: list[tuple[int, int]] = []  # (residual, bin)
        self.sources: list[int] = []
        self.clusters: list[int] = []

    def place(self, size: int, source: int, cluster: int) -> tuple[int, int]:
        """Bin and offset for a piece whose source and cluster are given as bit masks (0: none)."""
        order, sources, clusters = self.order, self.sources, self.clusters
        for k in range(bisect_left(order, (size, -1)), len(order)):
            left, b = order[k]
            if not (sources[b] & source or clusters[b] & cluster):
                del order[k]
                break
        else:
            b, left = len(sources), self.capacity
            sources.append(0)
            clusters.append(0)
        sources[b] |= source
        clusters[b] |= cluster
        insort(order, (left - size, b))
        return b, self.capacity - left


def pack_shard(rows: list[tuple], capacity: int, one_per_source: bool = True) -> list[tuple]:
    """(doc_id, piece, bin, start, length) of rows (doc_id, length, source, cluster), the longest first.

    A document above the capacity is cut into full pieces and a rest.
    """
    pieces = []
    for n, (doc_id, length, source, cluster) in enumerate(rows):
        for k in range(max(1, math.ceil(length / capacity))):
            pieces.append((-min(capacity, length - k * capacity), doc_id is None, doc_id or 0, k, n, doc_id, source, cluster))
    pieces.sort(key=lambda p: p[:5])
    seen: dict = {}
    for p in pieces:
        if p[7] is not None:
            seen[p[7]] = seen.get(p[7], 0) + 1
    source_bit: dict = {}
    cluster_bit: dict = {}  # only of clusters that can meet
    bins, out = BestFit(capacity), []
    for size, _, _, k, _, doc_id, source, cluster in pieces:
        s = 0 if source is None or not one_per_source else 1 << source_bit.setdefault(source, len(source_bit))
        c = 0 if seen.get(cluster, 0) < 2 else 1 << cluster_bit.setdefault(cluster, len(cluster_bit))
        b, start = bins.place(-size, s, c)
        out.append((doc_id, k, b, start, -size))
    return out


def best_fit_pack(rows: DataFrame, capacity: int = CAPACITY, shard_rows: int = SHARD_ROWS, one_per_source: bool = True) -> DataFrame:
    """doc_id, piece, bin_id, start, length for every piece of rows (doc_id, length, source, cluster).

    No bin holds two pieces of one source or one cluster; null sources and
    clusters conflict with nothing.  Rows are dealt by a hash of doc_id to
    shards of about shard_rows, and each shard fills bins of its own, so no task
    grows with the input.  Null lengths count as 0, and rows of length 0 are
    placed like others; repeated rows are packed each; an empty table gives an
    empty result.
    """
    shards = max(1, math.ceil(rows.count() / shard_rows))
    dealt = rows.select(
        F.col("doc_id").cast("long").alias("doc_id"),
        F.greatest(F.coalesce(F.col("length").cast("long"), F.lit(0)), F.lit(0)).alias("length"),
        F.col("source").cast("string").alias("source"),
        F.col("cluster").cast("string").alias("cluster"),
        F.pmod(F.xxhash64("doc_id"), F.lit(shards)).alias("shard"),
    )

    def pack(key, frame: pd.DataFrame) -> pd.DataFrame:
        got = pack_shard(
            [(None if pd.isna(i) else int(i), int(n), s, c) for i, n, s, c in zip(frame.doc_id, frame.length, frame.source, frame.cluster, strict=True)], capacity, one_per_source
        )
        out = pd.DataFrame(got, columns=["doc_id", "piece", "bin_id", "start", "length"])
        out["doc_id"] = out["doc_id"].astype("Int64")
        out["bin_id"] += int(key[0]) << 32
        return out

    return dealt.groupBy("shard").applyInPandas(pack, PACKED)


def pack_documents(docs: DataFrame, capacity: int = CAPACITY, cluster=None) -> DataFrame:
    """Pack whole texts by their UTF-8 bytes; equal texts are a cluster unless a column is given."""
    text = F.coalesce(F.col("text"), F.lit(""))
    same = F.when(F.length(text) > 0, F.md5(text.cast("binary"))) if cluster is None else cluster
    return best_fit_pack(docs.select("doc_id", F.octet_length(text).alias("length"), "source", same.alias("cluster")), capacity)
