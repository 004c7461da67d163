"""Removal of repeated multi-line passages, cut at content-defined places.

Every line is hashed; a rolling hash over the last two lines ends a chunk where
it divides by EVERY.  Where chunks end thus depends on near lines only, so a
passage is cut alike wherever it stands.  Chunks of several lines whose digest
recurs anywhere are compared, byte by byte, with the first one (by doc_id, then
place) and go if they are equal.  Only DataFrame functions are used.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import Workspace

EVERY = 3
LEAST_LINES = 2


def line_hashes(lines):
    """28 bits of each line's digest."""
    return F.transform(lines, lambda x: F.conv(F.substring(F.md5(x.cast("binary")), 1, 7), 16, 10).cast("long"))


def chunk_ends(h, every: int = EVERY):
    """For each chunk the number of lines up to and with its last, from the lines' hashes."""

    def ends(i):
        before = F.when(i > 1, F.element_at(h, F.greatest(i - 1, F.lit(1)))).otherwise(F.lit(0))
        return (i == F.size(h)) | ((before * 31 + F.element_at(h, i)) % every == 0)

    return F.filter(F.sequence(F.lit(1), F.size(h)), ends)


def remove_repeats(spark: SparkSession, docs: DataFrame, every: int = EVERY, least_lines: int = LEAST_LINES, passed: tuple[str, ...] = ()) -> DataFrame:
    """doc_id, text (without repeats), n_lines, n_removed and the passed columns per row of docs (doc_id, text).

    Null texts stay null with no line; a chunk that repeats within a document is
    a repeat, too.  Rows that repeat a doc_id count as one document; rows
    without id stay as they are.  A text whose lines all go becomes empty.
    Other columns are ignored; an empty table gives an empty result.
    """
    work = Workspace(spark, "linededup")
    # A cast for its own sake would make the two reads of the texts differ.
    rows = docs.select("doc_id" if docs.schema["doc_id"].dataType.typeName() == "long" else F.col("doc_id").cast("long").alias("doc_id"), "text", *passed)
    split = rows.select("doc_id", F.split("text", "\n", -1).alias("lines"))
    ended = split.where("doc_id is not null and lines is not null").select("doc_id", "lines", line_hashes(F.col("lines")).alias("hashes"))
    ended = ended.select("doc_id", "lines", chunk_ends(F.col("hashes"), every).alias("ends"))

    def spans(ends):
        return F.transform(ends, lambda e, i: F.struct((F.when(i > 0, F.element_at(ends, F.greatest(i, F.lit(1)))).otherwise(F.lit(0))).cast("int").alias("start"), e.cast("int").alias("end")))

    def body(lines, span):
        return F.array_join(F.slice(lines, span["start"] + 1, span["end"] - span["start"]), "\n")

    several = F.filter(spans(F.col("ends")), lambda s: s["end"] - s["start"] >= least_lines)
    chunks = ended.select("doc_id", F.explode(F.transform(several, lambda s: F.struct(F.xxhash64(body(F.col("lines"), s)).alias("key"), s["start"].alias("start"), s["end"].alias("end")))).alias("c"))
    chunks = work.keep(chunks.select("doc_id", "c.key", "c.start", "c.end"))

    place = F.struct("doc_id", "start", "end")
    first = chunks.groupBy("key").agg(F.count("*").alias("n"), F.min(place).alias("first")).where("n > 1").select("key", "first")
    first = work.keep(first)
    again = chunks.join(first, "key").where((F.col("doc_id") != F.col("first.doc_id")) | (F.col("start") != F.col("first.start"))).select("doc_id", "start", "end", "key")
    again = work.keep(again)

    # The first chunks' bytes go to where the others stand, and are compared there.  Both joins with the
    # texts deal them out by doc_id and are merged, so that one shuffle of the texts serves both.
    named = rows.where("doc_id is not null")
    owners = first.select(F.col("first.doc_id").alias("doc_id"), F.col("first.start").alias("start"), F.col("first.end").alias("end"), "key")
    owners = owners.groupBy("doc_id").agg(F.collect_list(F.struct("key", "start", "end")).alias("own"))
    texts = named.join(owners.hint("merge"), "doc_id").select(F.split("text", "\n", -1).alias("lines"), "own")
    # The size is asked for so that the text is split once, not once for every chunk.
    bodies = F.when(F.size("lines") > 0, F.transform("own", lambda o: F.struct(o["key"].alias("key"), body(F.col("lines"), o).alias("bytes"))))
    texts = texts.select(F.explode(bodies).alias("o")).select("o.key", "o.bytes")
    doubtful = again.join(texts, "key").groupBy("doc_id").agg(F.collect_set(F.struct("start", "end", "bytes")).alias("doubtful"))

    met = named.join(doubtful.hint("merge"), "doc_id", "left")
    met = met.unionByName(rows.where("doc_id is null"), allowMissingColumns=True).select("doc_id", "text", *passed, F.split("text", "\n", -1).alias("lines"), "doubtful")
    sure = F.filter("doubtful", lambda s: F.array_join(F.slice(F.col("lines"), s["start"] + 1, s["end"] - s["start"]), "\n") == s["bytes"])
    gone = F.array_sort(F.transform(sure, lambda s: F.struct(s["start"].alias("start"), s["end"].alias("end"))))
    met = met.select("doc_id", "text", *passed, "lines", F.when(F.col("doubtful").isNotNull(), gone).alias("gone"))
    # The lines between one chunk that goes and the next one; chunks never overlap.
    starts, ends = F.transform("gone", lambda g: g["start"]), F.transform("gone", lambda g: g["end"])
    between = F.zip_with(F.concat(F.array(F.lit(0)), ends), F.concat(starts, F.array(F.size("lines"))), lambda a, b: F.struct(a.alias("start"), b.alias("end")))
    left = F.flatten(F.transform(between, lambda g: F.slice(F.col("lines"), g["start"] + 1, g["end"] - g["start"])))
    met = met.select("doc_id", "text", *passed, "lines", F.when(F.size("gone") > 0, left).alias("left"))
    met = met.select("doc_id", "text", *passed, F.coalesce(F.size("lines"), F.lit(0)).alias("lines"), "left")
    n_lines = F.when(F.col("lines") < 0, 0).otherwise(F.col("lines")).cast("long")
    return met.select(
        "doc_id",
        F.when(F.col("left").isNotNull(), F.array_join("left", "\n")).otherwise(F.col("text")).alias("text"),
        n_lines.alias("n_lines"),
        F.when(F.col("left").isNotNull(), n_lines - F.size("left")).otherwise(F.lit(0)).cast("long").alias("n_removed"),
        *passed,
    )


ORACLE = f"""
WITH l AS (
  SELECT doc_id, unnest(string_split(text, chr(10))) AS line, generate_subscripts(string_split(text, chr(10)), 1) AS i
  FROM documents WHERE text IS NOT NULL
), h AS (
  SELECT *, CAST('0x' || substr(md5(line), 1, 7) AS BIGINT) AS h FROM l
), b AS (
  SELECT *, CASE WHEN (coalesce(lag(h) OVER (PARTITION BY doc_id ORDER BY i), 0) * 31 + h) % {EVERY} = 0 THEN 1 ELSE 0 END AS ends FROM h
), c AS (
  SELECT *, coalesce(sum(ends) OVER (PARTITION BY doc_id ORDER BY i ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS chunk FROM b
), g AS (
  SELECT doc_id, chunk, min(i) AS start, count(*) AS n, string_agg(line, chr(10) ORDER BY i) AS body FROM c GROUP BY doc_id, chunk
), r AS (
  SELECT doc_id, chunk, row_number() OVER (PARTITION BY body ORDER BY doc_id, start) AS k FROM g WHERE n >= {LEAST_LINES}
), k AS (
  SELECT c.doc_id, c.i, c.line, coalesce(r.k, 1) > 1 AS gone FROM c LEFT JOIN r ON r.doc_id = c.doc_id AND r.chunk = c.chunk
), t AS (
  SELECT doc_id, count(*) AS n_lines, count(*) FILTER (gone) AS n_removed,
         coalesce(string_agg(line, chr(10) ORDER BY i) FILTER (NOT gone), '') AS text
  FROM k GROUP BY doc_id
)
SELECT d.doc_id, t.text, CAST(coalesce(n_lines, 0) AS BIGINT) AS n_lines, CAST(coalesce(n_removed, 0) AS BIGINT) AS n_removed
FROM documents d LEFT JOIN t ON t.doc_id = d.doc_id
"""
