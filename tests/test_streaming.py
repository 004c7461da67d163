from pyspark.sql import functions as F

from cubeloom import catalog
from cubeloom.operators.cube import HighDimCube
from cubeloom.operators.relational import QUERIES
from cubeloom.plans.query import CubeQuery
from cubeloom.sources import fixtures as fx
from cubeloom.sources import generator
from cubeloom.streaming import maintain


def rows(df):
    return sorted(map(tuple, df.collect()), key=repr)


def test_stream_equals_batch(spark, sf, tmp_path):
    wide = fx.orders_wide(spark, sf)
    old, new = wide.where("tid % 5 < 3"), wide.where("tid % 5 >= 3")
    base = HighDimCube.build(wide, fx.ORDERS_DIMS, ["cents"])
    base = base.delete(new.select("tid")).compact()
    feed = new.withColumn("op", F.lit("insert"))
    feed = feed.union(feed.limit(20)).union(old.where("tid % 7 = 0").withColumn("op", F.lit("delete")))
    feed.repartition(4).write.parquet(str(tmp_path / "feed"))
    store = maintain.StreamedCube(base, str(tmp_path / "store"))
    stream = maintain.event_feed(spark, str(tmp_path / "feed"), feed.schema, 4)
    maintain.maintain_stream(stream, store, str(tmp_path / "check")).awaitTermination()
    # A batch that runs again leaves the same store.
    store.apply(feed, 0)
    q = CubeQuery({"status": "F"}, ("region", "oyear"), ("count", "sum(cents)"))
    want = HighDimCube.build(wide.where("not (tid % 5 < 3 and tid % 7 = 0)"), fx.ORDERS_DIMS, ["cents"]).answer(q)
    assert rows(store.current().answer(q)) == rows(want)


def run(spark, df, name, mode="append"):
    df.writeStream.format("memory").queryName(name).outputMode(mode).trigger(availableNow=True).start().awaitTermination()
    return spark.table(name)


def test_windows_and_duplicates(spark, sf, tmp_path):
    events = fx.read(spark, sf, "events")
    events.withColumn("d", F.dayofmonth("ts")).repartitionByRange(5, "ts").drop("d").write.parquet(str(tmp_path / "e"))
    feed = lambda: maintain.event_feed(spark, str(tmp_path / "e"), events.schema, 10)
    got = run(spark, maintain.windowed_counts(feed(), "1 day"), "tumbling", "complete")
    want = QUERIES["win_tumbling_events"](spark, sf)
    assert rows(got) == rows(want.select(F.col("start").cast("timestamp").alias("start"), "event_type", "n"))
    got = run(spark, maintain.session_counts(feed(), "6 hours"), "sessions", "complete")
    assert rows(got.select("user_id", "n")) == rows(QUERIES["win_session_events"](spark, sf).select("user_id", "n"))
    events.unionByName(events.limit(50)).write.parquet(str(tmp_path / "twice"))
    stream = maintain.event_feed(spark, str(tmp_path / "twice"), events.schema, 100)
    assert run(spark, maintain.without_duplicates(stream), "once").count() == events.count()


def test_late_rows_are_dropped(spark, tmp_path):
    # Lateness is judged by the watermark of the batch before, so a batch stands between.
    schema = "event_id long, ts timestamp, user_id long, event_type string"
    for k, (day, n) in enumerate([(1, 3), (10, 2), (11, 1), (1, 5), (20, 1)]):
        part = [(k * 10 + i, f"2024-01-{day:02d} 01:00:00", 1, "click") for i in range(n)]
        spark.createDataFrame(part, "event_id long, ts string, user_id long, event_type string").withColumn("ts", F.col("ts").cast("timestamp")).coalesce(1).write.mode("append").parquet(str(tmp_path / f"f{k}"))
    import os
    import shutil
    import time

    os.makedirs(tmp_path / "all")
    for k in range(5):
        [f] = [x for x in os.listdir(tmp_path / f"f{k}") if x.endswith(".parquet")]
        shutil.copy(tmp_path / f"f{k}" / f, tmp_path / "all" / f"{k}.parquet")
        os.utime(tmp_path / "all" / f"{k}.parquet", (time.time() - 100 + k, time.time() - 100 + k))
    stream = spark.readStream.schema(schema).option("maxFilesPerTrigger", 1).parquet(str(tmp_path / "all"))
    got = {str(r["start"])[:10]: r["n"] for r in run(spark, maintain.windowed_counts(stream, "1 day"), "late").collect()}
    assert got == {"2024-01-01": 3, "2024-01-10": 2, "2024-01-11": 1}


def test_generator_source(spark):
    df = generator.read(spark, tuples=25_000, dims=3, cardinality=10, skew=1)
    assert df.count() == 25_000 and df.rdd.getNumPartitions() == 3
    assert df.agg(F.max("s0")).first()[0] <= 9
    assert generator.read(spark, tuples=25_000, dims=3, cardinality=10, skew=1, first=10, last=12).select("tid").collect() == [(10,), (11,), (12,)]
    # A table's tuples get the codes that the source makes.
    for skew in (0, 1):
        made = generator.read(spark, tuples=1500, dims=3, cardinality=10, skew=skew)
        assert rows(generator.over(spark.range(1, 1501).toDF("tid"), 3, 10, skew)) == rows(made)
    assert any("orders.parquet" in f for f in catalog.QUERIES["generator_source"](spark, "/root/testdata/sf0.001").inputFiles())


def test_formats(spark, sf, tmp_path):
    nation = fx.read(spark, sf, "nation")
    for kind in ("csv", "json", "orc"):
        writer = nation.write.option("header", True) if kind == "csv" else nation.write
        writer.format(kind).save(str(tmp_path / kind))
        reader = spark.read.schema(nation.schema)
        reader = reader.option("header", True) if kind == "csv" else reader
        assert rows(reader.format(kind).load(str(tmp_path / kind)).select(nation.columns)) == rows(nation)
