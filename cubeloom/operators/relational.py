"""The relational operators around the cubes, each as a query on the given tables with its SQL."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F
from pyspark.sql.functions import udtf

from ..sources.fixtures import read

QUERIES: dict = {}
ORACLES: dict[str, str] = {}


def query(sql: str | None = None):
    def keep(f):
        QUERIES[f.__name__] = f
        if sql:
            ORACLES[f.__name__] = sql
        return f

    return keep


CENTS = "CAST(round(o_totalprice * 100) AS BIGINT)"
cents = lambda: F.round(F.col("o_totalprice") * 100).cast("long")
STAR = "orders JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey"


def star(spark: SparkSession, sf: str) -> DataFrame:
    """orders with its small dimension tables; Spark broadcasts those under its size threshold."""
    o, c, n, r = (read(spark, sf, t) for t in ("orders", "customer", "nation", "region"))
    return o.join(c, o.o_custkey == c.c_custkey).join(n, c.c_nationkey == n.n_nationkey).join(r, n.n_regionkey == r.r_regionkey)


# ---------------------------------------------------------------- scans, filters


@query("SELECT * FROM supplier")
def scan_parquet(spark, sf):
    return read(spark, sf, "supplier")


@query("SELECT l_orderkey, l_partkey, l_quantity FROM lineitem WHERE l_returnflag = 'R' AND l_linenumber = 1")
def scan_pruned(spark, sf):
    return read(spark, sf, "lineitem").where("l_returnflag = 'R' AND l_linenumber = 1").select("l_orderkey", "l_partkey", "l_quantity")


@query("SELECT o_orderkey, CAST(floor(o_totalprice / 50000) AS INTEGER) AS price_bin, CAST(year(o_orderdate) AS INTEGER) AS oyear FROM orders")
def proj_bins(spark, sf):
    return read(spark, sf, "orders").select("o_orderkey", F.floor(F.col("o_totalprice") / 50000).cast("int").alias("price_bin"), F.year("o_orderdate").alias("oyear"))


@query("SELECT o_orderkey, 'status' AS dim, o_orderstatus AS value FROM orders UNION ALL SELECT o_orderkey, 'priority', o_orderpriority FROM orders")
def unpivot_dims(spark, sf):
    return read(spark, sf, "orders").select("o_orderkey", F.col("o_orderstatus").alias("status"), F.col("o_orderpriority").alias("priority")).unpivot("o_orderkey", ["status", "priority"], "dim", "value")


@query("SELECT o_orderkey FROM orders WHERE o_orderstatus = 'F'")
def filter_eq(spark, sf):
    return read(spark, sf, "orders").where("o_orderstatus = 'F'").select("o_orderkey")


@query("SELECT o_orderkey FROM orders WHERE o_totalprice >= 100000 AND o_totalprice < 200000")
def filter_range(spark, sf):
    return read(spark, sf, "orders").where("o_totalprice >= 100000 AND o_totalprice < 200000").select("o_orderkey")


@query("SELECT o_orderkey FROM orders WHERE o_orderpriority IN ('1-URGENT', '5-LOW')")
def filter_in(spark, sf):
    return read(spark, sf, "orders").where(F.col("o_orderpriority").isin("1-URGENT", "5-LOW")).select("o_orderkey")


@query("SELECT p_partkey, p_name FROM part WHERE p_name LIKE 'blue%'")
def filter_like(spark, sf):
    return read(spark, sf, "part").where(F.col("p_name").like("blue%")).select("p_partkey", "p_name")


# ------------------------------------------------------------------------ joins


@query(f"SELECT r_name AS region, count(*) AS n, CAST(sum({CENTS}) AS BIGINT) AS cents FROM {STAR} GROUP BY r_name")
def join_star(spark, sf):
    return star(spark, sf).groupBy(F.col("r_name").alias("region")).agg(F.count("*").alias("n"), F.sum(cents()).alias("cents"))


@query("SELECT o_orderstatus AS status, o_orderpriority AS priority, count(*) AS n FROM orders GROUP BY ALL")
def join_block_merge(spark, sf):
    o = read(spark, sf, "orders").select((F.col("o_orderkey") + 1).alias("tid"), "o_orderstatus", "o_orderpriority")
    a, b = o.select("tid", F.col("o_orderstatus").alias("status")), o.select("tid", F.col("o_orderpriority").alias("priority"))
    return a.join(b.hint("merge"), "tid").groupBy("status", "priority").agg(F.count("*").alias("n"))


@query("SELECT a.n_name AS a, b.n_name AS b FROM nation a JOIN nation b ON a.n_regionkey = b.n_regionkey AND a.n_nationkey < b.n_nationkey")
def join_theta(spark, sf):
    n = read(spark, sf, "nation")
    a, b = n.select(F.col("n_name").alias("a"), F.col("n_regionkey").alias("r1"), F.col("n_nationkey").alias("k1")), n.select(F.col("n_name").alias("b"), F.col("n_regionkey").alias("r2"), F.col("n_nationkey").alias("k2"))
    return a.join(b, (F.col("r1") == F.col("r2")) & (F.col("k1") < F.col("k2"))).select("a", "b")


# Four price bands.
BANDS = ((0, 0, 50_000), (1, 50_000, 150_000), (2, 150_000, 300_000), (3, 300_000, 10_000_000))


@query("SELECT bin, count(*) AS n FROM orders JOIN (VALUES " + ", ".join(map(str, BANDS)) + ") b(bin, lo, hi) ON o_totalprice >= lo AND o_totalprice < hi GROUP BY bin")
def join_range_bins(spark, sf):
    bins = spark.createDataFrame(list(BANDS), "bin int, lo long, hi long")
    return read(spark, sf, "orders").join(F.broadcast(bins), (F.col("o_totalprice") >= F.col("lo")) & (F.col("o_totalprice") < F.col("hi"))).groupBy("bin").agg(F.count("*").alias("n"))


@query("SELECT p.event_id, c.event_id AS click_id FROM (SELECT * FROM events WHERE event_type = 'purchase') p ASOF LEFT JOIN (SELECT * FROM events WHERE event_type = 'click') c ON p.user_id = c.user_id AND p.ts > c.ts")
def join_asof(spark, sf):
    """Each purchase's latest earlier click of the user: one window over both kinds, no join."""
    w = W.partitionBy("user_id").orderBy("ts").rowsBetween(W.unboundedPreceding, -1)
    both = read(spark, sf, "events").where(F.col("event_type").isin("purchase", "click"))
    last = F.last(F.when(F.col("event_type") == "click", F.col("event_id")), ignorenulls=True).over(w)
    return both.withColumn("click_id", last).where("event_type = 'purchase'").select("event_id", "click_id")


@query("SELECT c_custkey FROM customer WHERE EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey)")
def join_semi(spark, sf):
    c, o = read(spark, sf, "customer"), read(spark, sf, "orders")
    return c.join(o, c.c_custkey == o.o_custkey, "left_semi").select("c_custkey")


@query("SELECT c_custkey FROM customer WHERE NOT EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey)")
def join_anti(spark, sf):
    c, o = read(spark, sf, "customer"), read(spark, sf, "orders")
    return c.join(o, c.c_custkey == o.o_custkey, "left_anti").select("c_custkey")


@query("SELECT CAST(quality AS BIGINT) AS quality, count(*) AS n FROM documents LEFT JOIN labels USING (doc_id) GROUP BY quality")
def join_left_labels(spark, sf):
    return read(spark, sf, "documents").join(read(spark, sf, "labels"), "doc_id", "left").groupBy(F.col("quality").cast("long").alias("quality")).agg(F.count("*").alias("n"))


@query("SELECT coalesce(a.k, b.k) AS nation, a.n AS customers, b.n AS suppliers FROM (SELECT c_nationkey AS k, count(*) AS n FROM customer GROUP BY 1) a FULL JOIN (SELECT s_nationkey AS k, count(*) AS n FROM supplier GROUP BY 1) b ON a.k = b.k")
def join_full(spark, sf):
    a = read(spark, sf, "customer").groupBy(F.col("c_nationkey").alias("nation")).agg(F.count("*").alias("customers"))
    b = read(spark, sf, "supplier").groupBy(F.col("s_nationkey").alias("nation")).agg(F.count("*").alias("suppliers"))
    return a.join(b, "nation", "full")


@query("SELECT n_name AS nation, c_custkey FROM nation JOIN (SELECT c_nationkey, c_custkey, row_number() OVER (PARTITION BY c_nationkey ORDER BY c_acctbal DESC, c_custkey) AS k FROM customer) ON c_nationkey = n_nationkey AND k <= 2")
def join_lateral(spark, sf):
    """Two richest customers per nation; a window limit instead of a correlated subquery, which would rescan."""
    w = W.partitionBy("c_nationkey").orderBy(F.desc("c_acctbal"), "c_custkey")
    best = read(spark, sf, "customer").select("c_nationkey", "c_custkey", F.row_number().over(w).alias("k")).where("k <= 2")
    return read(spark, sf, "nation").join(best, F.col("n_nationkey") == F.col("c_nationkey")).select(F.col("n_name").alias("nation"), "c_custkey")


# ----------------------------------------------------------------- aggregation


@query(f"SELECT c_mktsegment AS segment, count(*) AS n, CAST(sum({CENTS}) AS BIGINT) AS cents FROM orders JOIN customer ON o_custkey = c_custkey GROUP BY 1")
def agg_hash(spark, sf):
    o, c = read(spark, sf, "orders"), read(spark, sf, "customer")
    return o.join(c, o.o_custkey == c.c_custkey).groupBy(F.col("c_mktsegment").alias("segment")).agg(F.count("*").alias("n"), F.sum(cents()).alias("cents"))


@query("SELECT o_orderpriority AS priority, count(DISTINCT o_custkey) AS customers FROM orders GROUP BY 1")
def agg_distinct(spark, sf):
    return read(spark, sf, "orders").groupBy(F.col("o_orderpriority").alias("priority")).agg(F.count_distinct("o_custkey").alias("customers"))


@query("SELECT r_name AS region, n_name AS nation, count(*) AS n FROM nation JOIN region ON n_regionkey = r_regionkey JOIN customer ON c_nationkey = n_nationkey GROUP BY ROLLUP (r_name, n_name)")
def agg_rollup(spark, sf):
    c, n, r = read(spark, sf, "customer"), read(spark, sf, "nation"), read(spark, sf, "region")
    rows = c.join(n, c.c_nationkey == n.n_nationkey).join(r, n.n_regionkey == r.r_regionkey).select(F.col("r_name").alias("region"), F.col("n_name").alias("nation"))
    return rows.rollup("region", "nation").agg(F.count("*").alias("n"))


@query("SELECT o_orderstatus AS status, o_orderpriority AS priority, count(*) AS n FROM orders GROUP BY CUBE (o_orderstatus, o_orderpriority)")
def agg_cube(spark, sf):
    return read(spark, sf, "orders").select(F.col("o_orderstatus").alias("status"), F.col("o_orderpriority").alias("priority")).cube("status", "priority").agg(F.count("*").alias("n"))


@query("SELECT o_orderstatus AS status, o_orderpriority AS priority, count(*) AS n FROM orders GROUP BY GROUPING SETS ((o_orderstatus), (o_orderpriority), ())")
def agg_gsets(spark, sf):
    rows = read(spark, sf, "orders").select(F.col("o_orderstatus").alias("status"), F.col("o_orderpriority").alias("priority"))
    return rows.groupingSets([[F.col("status")], [F.col("priority")], []], F.col("status"), F.col("priority")).agg(F.count("*").alias("n")).select("status", "priority", "n")


@query("SELECT CAST(year(o_orderdate) AS INTEGER) AS oyear, nullif(count(*) FILTER (o_orderstatus = 'F'), 0) AS f, nullif(count(*) FILTER (o_orderstatus = 'O'), 0) AS o, nullif(count(*) FILTER (o_orderstatus = 'P'), 0) AS p FROM orders GROUP BY 1")
def agg_pivot(spark, sf):
    return read(spark, sf, "orders").groupBy(F.year("o_orderdate").alias("oyear")).pivot("o_orderstatus", ["F", "O", "P"]).count().toDF("oyear", "f", "o", "p")


@query("SELECT n_name AS nation, count(*) AS n FROM orders JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey GROUP BY 1 HAVING count(*) >= 600")
def agg_having(spark, sf):
    return star(spark, sf).groupBy(F.col("n_name").alias("nation")).agg(F.count("*").alias("n")).where("n >= 600")


@query()
def agg_approx(spark, sf):
    a = read(spark, sf, "lineitem").agg(F.approx_count_distinct("l_partkey").alias("parts"), F.hll_sketch_estimate(F.hll_sketch_agg("l_partkey")).alias("parts_hll"))
    return a.crossJoin(read(spark, sf, "orders").agg(F.percentile_approx("o_totalprice", 0.5).alias("median_price")))


@query("SELECT c_mktsegment AS segment, arg_max(o_orderkey, (o_totalprice, -o_orderkey)) AS orderkey FROM orders JOIN customer ON o_custkey = c_custkey GROUP BY 1")
def agg_maxby(spark, sf):
    return star(spark, sf).groupBy(F.col("c_mktsegment").alias("segment")).agg(F.max_by("o_orderkey", F.struct("o_totalprice", -F.col("o_orderkey"))).alias("orderkey"))


# --------------------------------------------------------------------- windows

_BY_NATION = f"SELECT r_name AS region, n_name AS nation, CAST(sum({CENTS}) AS BIGINT) AS cents FROM {STAR} GROUP BY 1, 2"


@query(f"SELECT *, CAST(dense_rank() OVER (PARTITION BY region ORDER BY cents DESC) AS INTEGER) AS rank FROM ({_BY_NATION})")
def win_rank(spark, sf):
    sums = star(spark, sf).groupBy(F.col("r_name").alias("region"), F.col("n_name").alias("nation")).agg(F.sum(cents()).alias("cents"))
    return sums.withColumn("rank", F.dense_rank().over(W.partitionBy("region").orderBy(F.desc("cents"))))


GAPS_SQL = "SELECT dim, value, CAST(row_number() OVER w AS INTEGER) AS position, tid - coalesce(lag(tid) OVER w, 0) AS gap FROM (SELECT CAST(o_orderkey + 1 AS BIGINT) AS tid, 'status' AS dim, o_orderstatus AS value FROM orders UNION ALL SELECT CAST(o_orderkey + 1 AS BIGINT), 'priority', o_orderpriority FROM orders) WINDOW w AS (PARTITION BY dim, value ORDER BY tid)"


@query(GAPS_SQL)
def win_lag_gap(spark, sf):
    rows = read(spark, sf, "orders").select((F.col("o_orderkey") + 1).cast("long").alias("tid"), F.col("o_orderstatus").alias("status"), F.col("o_orderpriority").alias("priority")).unpivot("tid", ["status", "priority"], "dim", "value")
    w = W.partitionBy("dim", "value").orderBy("tid")
    return rows.select("dim", "value", F.row_number().over(w).alias("position"), (F.col("tid") - F.coalesce(F.lag("tid").over(w), F.lit(0))).alias("gap"))


@query(f"SELECT o_orderkey, CAST(sum({CENTS}) OVER (PARTITION BY c_mktsegment ORDER BY o_orderkey) AS BIGINT) AS running FROM orders JOIN customer ON o_custkey = c_custkey")
def win_running(spark, sf):
    w = W.partitionBy("c_mktsegment").orderBy("o_orderkey").rowsBetween(W.unboundedPreceding, 0)
    return star(spark, sf).select("o_orderkey", F.sum(cents()).over(w).alias("running"))


@query(f"WITH d AS (SELECT r_name AS region, CAST(o_orderdate AS DATE) AS day, count(*) AS n FROM {STAR} GROUP BY 1, 2) SELECT region, day, CAST(sum(n) OVER (PARTITION BY region ORDER BY day RANGE BETWEEN INTERVAL 6 DAYS PRECEDING AND CURRENT ROW) AS BIGINT) AS week FROM d")
def win_range(spark, sf):
    d = star(spark, sf).groupBy(F.col("r_name").alias("region"), F.to_date("o_orderdate").alias("day")).agg(F.count("*").alias("n"))
    w = W.partitionBy("region").orderBy(F.unix_date("day")).rangeBetween(-6, 0)
    return d.select("region", "day", F.sum("n").over(w).alias("week"))


@query("SELECT c_custkey, CAST(ntile(4) OVER (PARTITION BY c_mktsegment ORDER BY c_acctbal, c_custkey) AS INTEGER) AS quartile FROM customer")
def win_ntile(spark, sf):
    return read(spark, sf, "customer").select("c_custkey", F.ntile(4).over(W.partitionBy("c_mktsegment").orderBy("c_acctbal", "c_custkey")).alias("quartile"))


@query("SELECT CAST(date_trunc('day', ts) AS TIMESTAMP) AS start, event_type, count(*) AS n FROM events GROUP BY 1, 2")
def win_tumbling_events(spark, sf):
    return read(spark, sf, "events").groupBy(F.window("ts", "1 day").alias("w"), "event_type").agg(F.count("*").alias("n")).select(F.col("w.start").alias("start"), "event_type", "n")


@query("SELECT CAST(date_trunc('day', ts) - to_days(CAST(k AS INTEGER)) AS TIMESTAMP) AS start, count(*) AS n FROM events, range(2) t(k) GROUP BY 1")
def win_sliding_events(spark, sf):
    return read(spark, sf, "events").groupBy(F.window("ts", "2 days", "1 day").alias("w")).agg(F.count("*").alias("n")).select(F.col("w.start").alias("start"), "n")


@query("""WITH g AS (SELECT user_id, ts, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts) < INTERVAL 6 HOURS THEN 0 ELSE 1 END AS new FROM events),
 s AS (SELECT *, sum(new) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS k FROM g)
 SELECT user_id, min(ts) AS start, count(*) AS n FROM s GROUP BY user_id, k""")
def win_session_events(spark, sf):
    return read(spark, sf, "events").groupBy("user_id", F.session_window("ts", "6 hours").alias("w")).agg(F.count("*").alias("n")).select("user_id", F.col("w.start").alias("start"), "n")


# ------------------------------------------------------------- top-k, set operators


@query("SELECT c_mktsegment AS segment, n_name AS nation, count(*) AS n FROM orders JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey GROUP BY 1, 2 ORDER BY n DESC, 1, 2 LIMIT 10")
def topk_cells(spark, sf):
    return star(spark, sf).groupBy(F.col("c_mktsegment").alias("segment"), F.col("n_name").alias("nation")).agg(F.count("*").alias("n")).orderBy(F.desc("n"), "segment", "nation").limit(10)


@query("SELECT dim, value, n FROM (SELECT *, row_number() OVER (PARTITION BY dim ORDER BY n DESC, value) AS k FROM (SELECT 'status' AS dim, o_orderstatus AS value, count(*) AS n FROM orders GROUP BY 2 UNION ALL SELECT 'priority', o_orderpriority, count(*) FROM orders GROUP BY 2)) WHERE k <= 2")
def topk_per_dim(spark, sf):
    counts = unpivot_dims(spark, sf).groupBy("dim", "value").agg(F.count("*").alias("n"))
    return counts.withColumn("k", F.row_number().over(W.partitionBy("dim").orderBy(F.desc("n"), "value"))).where("k <= 2").drop("k")


def _two(spark, sf):
    o = read(spark, sf, "orders").select((F.col("o_orderkey") + 1).cast("long").alias("tid"), "o_orderstatus", "o_orderdate")
    return o.where("o_orderstatus = 'F'").select("tid"), o.where(F.year("o_orderdate") == 1997).select("tid")


_A, _B = "SELECT CAST(o_orderkey + 1 AS BIGINT) AS tid FROM orders WHERE o_orderstatus = 'F'", "SELECT CAST(o_orderkey + 1 AS BIGINT) AS tid FROM orders WHERE year(o_orderdate) = 1997"


@query(f"{_A} UNION {_B}")
def set_union(spark, sf):
    a, b = _two(spark, sf)
    return a.union(b).distinct()


@query(f"{_A} INTERSECT {_B}")
def set_intersect(spark, sf):
    a, b = _two(spark, sf)
    return a.intersect(b)


@query(f"{_A} EXCEPT {_B}")
def set_except(spark, sf):
    a, b = _two(spark, sf)
    return a.exceptAll(b)


# ------------------------------------------------------------------- functions


@query("SELECT p_partkey, split_part(p_name, ' ', 1) AS word1, upper(p_brand) AS brand, CAST(split_part(p_brand, '#', 2) AS INTEGER) AS number, length(p_name) AS chars FROM part")
def fn_string(spark, sf):
    return read(spark, sf, "part").select("p_partkey", F.element_at(F.split("p_name", " "), 1).alias("word1"), F.upper("p_brand").alias("brand"), F.substring_index("p_brand", "#", -1).cast("int").alias("number"), F.length("p_name").cast("long").alias("chars"))


@query("SELECT CAST(year(o_orderdate) AS INTEGER) AS y, CAST(quarter(o_orderdate) AS INTEGER) AS q, CAST(month(o_orderdate) AS INTEGER) AS m, CAST(dayofweek(o_orderdate) AS INTEGER) AS dow, count(*) AS n FROM orders GROUP BY ALL")
def fn_date(spark, sf):
    d = F.col("o_orderdate")
    return read(spark, sf, "orders").groupBy(F.year(d).alias("y"), F.quarter(d).alias("q"), F.month(d).alias("m"), (F.dayofweek(d) - 1).alias("dow")).agg(F.count("*").alias("n"))


@query("SELECT n_name AS nation, count(*) AS n, CAST(ceil(count(*) / 1024.0) AS BIGINT) AS pages, CAST(bit_count(count(*)) AS INTEGER) AS ones, count(*) << 2 AS four, CAST(floor(log2(count(*))) AS INTEGER) AS magnitude FROM orders JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey GROUP BY 1")
def fn_math(spark, sf):
    sizes = star(spark, sf).groupBy(F.col("n_name").alias("nation")).agg(F.count("*").alias("n"))
    return sizes.select("nation", "n", F.ceil(F.col("n") / 1024).alias("pages"), F.bit_count("n").alias("ones"), F.shiftleft("n", 2).alias("four"), (F.length(F.bin("n")) - 1).alias("magnitude"))


_LISTS = f"SELECT r_name AS region, list(o_orderkey) FILTER (o_orderstatus = 'F') AS a, list(o_orderkey) FILTER (o_orderpriority = '5-LOW') AS b FROM {STAR} GROUP BY 1"


@query(f"SELECT region, len(list_intersect(a, b)) AS both, len(list_distinct(list_concat(a, b))) AS any, len(a) - len(list_intersect(a, b)) AS only_a FROM ({_LISTS})")
def fn_array(spark, sf):
    lists = star(spark, sf).groupBy(F.col("r_name").alias("region")).agg(F.collect_list(F.when(F.col("o_orderstatus") == "F", F.col("o_orderkey"))).alias("a"), F.collect_list(F.when(F.col("o_orderpriority") == "5-LOW", F.col("o_orderkey"))).alias("b"))
    size = lambda x: F.size(x).cast("long")
    return lists.select("region", size(F.array_intersect("a", "b")).alias("both"), size(F.array_union("a", "b")).alias("any"), size(F.array_except("a", "b")).alias("only_a"))


@query("SELECT event_id, CAST(json_extract_string(props, '$.k') AS INTEGER) AS k FROM events")
def fn_json(spark, sf):
    return read(spark, sf, "events").select("event_id", F.get_json_object("props", "$.k").cast("int").alias("k"))


@query("SELECT o_orderkey, CASE o_orderstatus WHEN 'F' THEN 1 WHEN 'O' THEN 2 WHEN 'P' THEN 3 END AS code FROM orders")
def fn_map(spark, sf):
    codes = F.map_from_arrays(F.array(*map(F.lit, "FOP")), F.array(*map(F.lit, (1, 2, 3))))
    return read(spark, sf, "orders").select("o_orderkey", F.try_element_at(codes, "o_orderstatus").alias("code"))


# ------------------------------------------------------------------ discretisers


@query("SELECT CAST(floor(o_totalprice / 25000) AS INTEGER) AS bin, count(*) AS n FROM orders GROUP BY 1")
def bin_width(spark, sf):
    return read(spark, sf, "orders").groupBy(F.floor(F.col("o_totalprice") / 25000).cast("int").alias("bin")).agg(F.count("*").alias("n"))


@query("SELECT c_mktsegment AS segment, bin, count(*) AS n FROM (SELECT c_mktsegment, ntile(10) OVER (PARTITION BY c_mktsegment ORDER BY c_acctbal, c_custkey) AS bin FROM customer) GROUP BY 1, 2")
def bin_ntile(spark, sf):
    w = W.partitionBy("c_mktsegment").orderBy("c_acctbal", "c_custkey")
    return read(spark, sf, "customer").select(F.col("c_mktsegment").alias("segment"), F.ntile(10).over(w).alias("bin")).groupBy("segment", "bin").agg(F.count("*").alias("n"))


@query("WITH c AS (SELECT p_brand AS brand, count(*) AS n FROM part GROUP BY 1), t AS (SELECT brand FROM c ORDER BY n DESC, brand LIMIT 5) SELECT coalesce(t.brand, 'other') AS brand, CAST(sum(n) AS BIGINT) AS n FROM c LEFT JOIN t USING (brand) GROUP BY 1")
def bin_topn(spark, sf):
    counts = read(spark, sf, "part").groupBy(F.col("p_brand").alias("brand")).agg(F.count("*").alias("n"))
    top = counts.orderBy(F.desc("n"), "brand").limit(5).select("brand", F.col("brand").alias("named"))
    return counts.join(F.broadcast(top), "brand", "left").groupBy(F.coalesce("named", F.lit("other")).alias("brand")).agg(F.sum("n").alias("n"))


# -------------------------------------------------------------------- functions of tables


@udtf(returnType="mask: int, width: int")
class Cuboids:
    """Masks of a fragment's cuboids."""

    def eval(self, width: int):
        for mask in range(1, 1 << width):
            yield mask, mask.bit_count()


_CUBOID = ", ".join(f"CASE WHEN m & {1 << i} <> 0 THEN {x} END AS v{i}" for i, x in enumerate(("o_orderstatus", "o_orderpriority", "year(o_orderdate)")))


@query(
    "SELECT CAST(m AS INTEGER) AS mask, CAST(bit_count(m) AS INTEGER) AS width, count(*) AS cells, CAST(sum(n) AS BIGINT) AS n "
    f"FROM (SELECT m, v0, v1, v2, count(*) AS n FROM (SELECT m, {_CUBOID} FROM orders, range(1, 8) t(m)) GROUP BY ALL) GROUP BY 1, 2"
)
def udtf_cuboids(spark, sf):
    """Every cuboid of a fragment of orders: its cells, and the tuples in them; from distinct combinations."""
    dims = ("status", "priority", "oyear")
    o = read(spark, sf, "orders").select(F.col("o_orderstatus").alias("status"), F.col("o_orderpriority").alias("priority"), F.year("o_orderdate").alias("oyear"))
    finest = o.groupBy(*dims).agg(F.count("*").alias("n"))
    met = finest.lateralJoin(Cuboids(F.lit(len(dims))))
    cell = F.struct(*[F.when(F.col("mask").bitwiseAND(F.lit(1 << i)) != 0, F.col(d)).alias(d) for i, d in enumerate(dims)])
    return met.groupBy("mask", "width").agg(F.count_distinct(cell).alias("cells"), F.sum("n").alias("n"))
