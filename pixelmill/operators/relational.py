"""Operators around the methods: scans, filters, joins, aggregations, windows, set operations, functions, sampling.

Each is a query on a named table, written with the DataFrame API where that has it, with its SQL to compare.
"""

from __future__ import annotations

import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.window import WindowSpec

from pixelmill.session import written
from pixelmill.sources.tables import load_table, quantise

QUERIES: dict = {}
ORACLES: dict[str, str] = {}


def query(name: str, sql: str | None, *args):
    """Register a query; given a table and columns, the function takes that table instead of session and folder."""

    def add(fn):
        QUERIES[name] = (lambda spark, sf: fn(*(load_table(spark, sf, *a) for a in args))) if args else fn
        if sql:
            ORACLES[name] = sql
        return fn

    return add


def n() -> Column:
    """Columns need a session, so they are made when a query runs."""
    return F.count(F.lit(1)).alias("n")


LI = ("lineitem", "l_orderkey", "l_partkey", "l_suppkey", "l_linenumber", "l_quantity", "l_extendedprice", "l_discount", "l_tax", "l_returnflag", "l_linestatus", "l_shipdate")
ORD = ("orders", "o_orderkey", "o_custkey", "o_orderstatus", "o_totalprice", "o_orderdate", "o_orderpriority")
EV = ("events", "event_id", "ts", "user_id", "event_type", "value", "props")
EMB = ("embeddings", "vec_id", "embedding", "label")

# ---- scans and projections ------------------------------------------------------------------------------------

COUNTED = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


@query("scan_counts", " UNION ALL ".join(f"SELECT '{t}' AS name, count(*) AS n FROM {t}" for t in COUNTED))
def scan_counts(spark: SparkSession, sf: str) -> DataFrame:
    parts = [load_table(spark, sf, t).agg(n()).select(F.lit(t).alias("name"), "n") for t in COUNTED]
    out = parts[0]
    for p in parts[1:]:
        out = out.unionByName(p)
    return out


query("scan_pruned", "SELECT l_returnflag, CAST(sum(l_linenumber) AS BIGINT) AS total FROM lineitem GROUP BY 1", ("lineitem", "l_returnflag", "l_linenumber"))(lambda li: li.groupBy("l_returnflag").agg(F.sum("l_linenumber").alias("total")))


@query("scan_partition_pruned", "SELECT o_orderstatus, count(*) AS n FROM orders WHERE o_orderstatus = 'F' GROUP BY 1")
def scan_partition_pruned(spark, sf):
    """Partitioned by status when written, so that a filter on it reads one folder."""
    path = _scratch(spark, "by-status")
    load_table(spark, sf, "orders", "o_orderkey", "o_orderstatus").write.partitionBy("o_orderstatus").parquet(path)
    return spark.read.parquet(path).where("o_orderstatus = 'F'").groupBy("o_orderstatus").agg(n())


def _scratch(spark, name: str) -> str:
    import uuid

    from pixelmill.session import shared_folder

    return f"{shared_folder(spark)}/{name}-{uuid.uuid4().hex}"


@query("json_roundtrip", "SELECT event_id, event_type, round(value, 6) AS value FROM events")
def json_roundtrip(spark, sf):
    path, ev = _scratch(spark, "json"), load_table(spark, sf, "events", "event_id", "event_type", "value")
    ev.write.json(path)
    return spark.read.schema(ev.schema).json(path).select("event_id", "event_type", F.round("value", 6).alias("value"))


@query("csv_roundtrip", "SELECT c_custkey, c_name, c_mktsegment FROM customer")
def csv_roundtrip(spark, sf):
    path, c = _scratch(spark, "csv"), load_table(spark, sf, "customer", "c_custkey", "c_name", "c_mktsegment")
    c.write.option("header", True).csv(path)
    return spark.read.schema(c.schema).option("header", True).csv(path)


@query("orc_roundtrip", "SELECT p_partkey, p_brand, p_size FROM part")
def orc_roundtrip(spark, sf):
    path = _scratch(spark, "orc")
    load_table(spark, sf, "part", "p_partkey", "p_brand", "p_size").write.orc(path)
    return spark.read.orc(path)


@query("sink_roundtrip", "SELECT o_orderkey, o_custkey, o_orderpriority FROM orders")
def sink_roundtrip(spark, sf):
    """Partitioned, sorted within files, and read back."""
    path = _scratch(spark, "orders")
    o = load_table(spark, sf, "orders", "o_orderkey", "o_custkey", "o_orderpriority")
    o.repartition("o_orderpriority").sortWithinPartitions("o_orderkey").write.partitionBy("o_orderpriority").parquet(path)
    return spark.read.parquet(path).select("o_orderkey", "o_custkey", "o_orderpriority")


query("quantize_pixels", "SELECT vec_id, CAST(pos AS INTEGER) AS pos, CAST(floor((CAST(embedding[pos + 1] AS DOUBLE) + 1) * 127.5) AS BIGINT) AS v FROM (SELECT vec_id, embedding, unnest(range(64)) AS pos FROM embeddings)", EMB)(lambda e: e.select("vec_id", F.posexplode(quantise(F.col("embedding"))).alias("pos", "v")))
query("project_revenue", "SELECT l_returnflag, round(sum(l_extendedprice * (1 - l_discount)), 2) AS revenue FROM lineitem GROUP BY 1", LI)(lambda li: li.groupBy("l_returnflag").agg(F.round(F.sum(F.col("l_extendedprice") * (1 - F.col("l_discount"))), 2).alias("revenue")))
query("case_size_band", "SELECT CASE WHEN p_size < 10 THEN 'small' WHEN p_size < 30 THEN 'middle' ELSE 'large' END AS band, count(*) AS n FROM part GROUP BY 1", ("part", "p_size"))(lambda p: p.groupBy(F.when(F.col("p_size") < 10, "small").when(F.col("p_size") < 30, "middle").otherwise("large").alias("band")).agg(n()))
query("cast_nulls", "SELECT event_id, TRY_CAST(event_type AS BIGINT) AS as_number, coalesce(nullif(event_type, 'click'), 'none') AS kind FROM events", EV)(lambda e: e.select("event_id", F.col("event_type").try_cast("bigint").alias("as_number"), F.coalesce(F.nullif("event_type", F.lit("click")), F.lit("none")).alias("kind")))

# ---- filters --------------------------------------------------------------------------------------------------

query("filter_range", "SELECT count(*) AS n FROM lineitem WHERE l_quantity BETWEEN 10 AND 20 AND l_shipdate >= TIMESTAMP '1997-01-01'", LI)(lambda li: li.where(F.col("l_quantity").between(10, 20) & (F.col("l_shipdate") >= F.lit("1997-01-01").cast("timestamp_ntz"))).agg(n()))
query("filter_in", "SELECT o_orderpriority, count(*) AS n FROM orders WHERE o_orderstatus IN ('F', 'O') GROUP BY 1", ORD)(lambda o: o.where(F.col("o_orderstatus").isin("F", "O")).groupBy("o_orderpriority").agg(n()))
query("filter_like", "SELECT p_brand, count(*) AS n FROM part WHERE p_name LIKE '%a%' GROUP BY 1", ("part", "p_name", "p_brand"))(lambda p: p.where(F.col("p_name").like("%a%")).groupBy("p_brand").agg(n()))
query("filter_null_safe", "SELECT count(*) AS n FROM events WHERE TRY_CAST(event_type AS BIGINT) IS NOT DISTINCT FROM NULL", EV)(lambda e: e.where(F.col("event_type").try_cast("bigint").eqNullSafe(F.lit(None))).agg(n()))
query("filter_mixed", "SELECT count(*) AS n FROM lineitem WHERE (l_discount > 0.05 OR l_tax < 0.02) AND NOT l_returnflag = 'N'", LI)(lambda li: li.where(((F.col("l_discount") > 0.05) | (F.col("l_tax") < 0.02)) & ~(F.col("l_returnflag") == "N")).agg(n()))

# ---- joins ----------------------------------------------------------------------------------------------------

def on_order() -> Column:
    return F.col("o_orderkey") == F.col("l_orderkey")


JOINED = "SELECT o_orderpriority, count(*) AS n FROM orders JOIN lineitem ON o_orderkey = l_orderkey GROUP BY 1"
L2, O2 = ("lineitem", "l_orderkey", "l_quantity", "l_suppkey"), ("orders", "o_orderkey", "o_orderpriority", "o_custkey")
query("join_orders_lineitem", JOINED, O2, L2)(lambda o, li: o.join(li, on_order()).groupBy("o_orderpriority").agg(n()))
query("join_sort_merge", JOINED, O2, L2)(lambda o, li: o.hint("merge").join(li, on_order()).groupBy("o_orderpriority").agg(n()))
query("join_shuffle_hash", JOINED, O2, L2)(lambda o, li: o.hint("shuffle_hash").join(li, on_order()).groupBy("o_orderpriority").agg(n()))
query("join_broadcast_nation", "SELECT r_name, count(*) AS n FROM supplier JOIN nation ON s_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY 1", ("supplier", "s_nationkey"), ("nation", "n_nationkey", "n_regionkey"), ("region", "r_regionkey", "r_name"))(lambda s, na, r: s.join(F.broadcast(na), s.s_nationkey == na.n_nationkey).join(F.broadcast(r), na.n_regionkey == r.r_regionkey).groupBy("r_name").agg(n()))
query("join_left_outer", "SELECT count(*) AS n, count(l_orderkey) AS matched FROM orders LEFT JOIN lineitem ON o_orderkey = l_orderkey", O2, L2)(lambda o, li: o.join(li, on_order(), "left").agg(n(), F.count("l_orderkey").alias("matched")))
query("join_full_outer", "SELECT count(*) AS n, count(a.o_orderkey) AS lefts, count(b.l_orderkey) AS rights FROM (SELECT * FROM orders WHERE o_orderkey % 2 = 0) a FULL JOIN (SELECT * FROM lineitem WHERE l_orderkey % 3 = 0) b ON o_orderkey = l_orderkey", O2, L2)(lambda o, li: o.where("o_orderkey % 2 = 0").join(li.where("l_orderkey % 3 = 0"), on_order(), "full").agg(n(), F.count("o_orderkey").alias("lefts"), F.count("l_orderkey").alias("rights")))
query("join_semi_labels", "SELECT lang, count(*) AS n FROM documents WHERE doc_id IN (SELECT doc_id FROM labels WHERE quality = 1) GROUP BY 1", ("documents", "doc_id", "lang"), ("labels", "doc_id", "quality"))(lambda d, lb: d.join(lb.where("quality = 1"), "doc_id", "left_semi").groupBy("lang").agg(n()))
query("join_anti_orders", "SELECT count(*) AS n FROM orders WHERE NOT EXISTS (SELECT 1 FROM lineitem WHERE l_orderkey = o_orderkey)", O2, L2)(lambda o, li: o.join(li, on_order(), "left_anti").agg(n()))
query("join_cross_centers", "SELECT r_name, count(*) AS n FROM region, nation GROUP BY 1", ("region", "r_name"), ("nation", "n_name"))(lambda r, na: r.join(F.broadcast(na)).groupBy("r_name").agg(n()))
BANDS = "(VALUES (0, 0, 1000), (1, 1000, 1500), (2, 1500, 100000)) AS b(band, low, high)"


@query("join_range_price", f"SELECT CAST(band AS INTEGER) AS band, count(*) AS n FROM part JOIN {BANDS} ON p_retailprice >= low AND p_retailprice < high GROUP BY 1")
def join_range_price(spark, sf):
    """Ranges are cut into price cells: an equi-join on the cell, and the inequality on what meets."""
    width = 500
    bands = spark.createDataFrame([(0, 0, 1000), (1, 1000, 1500), (2, 1500, 100000)], "band int, low int, high int")
    cells = bands.withColumn("cell", F.explode(F.sequence(F.floor(F.col("low") / width), F.floor(F.col("high") / width))))
    p = load_table(spark, sf, "part", "p_retailprice").withColumn("cell", F.floor(F.col("p_retailprice") / width))
    return p.join(cells, "cell").where("p_retailprice >= low and p_retailprice < high").groupBy("band").agg(n())


query("join_neighbours_k", "SELECT a.vec_id AS a, b.vec_id AS b FROM embeddings a JOIN embeddings b ON b.vec_id - a.vec_id BETWEEN 1 AND 2", ("embeddings", "vec_id"))(lambda e: e.select(F.col("vec_id").alias("a"), F.explode(F.sequence(F.col("vec_id") + 1, F.col("vec_id") + 2)).alias("b")).join(e.select(F.col("vec_id").alias("b")), "b").select("a", "b"))


@query("join_interval_events", "SELECT a.event_id AS error_id, count(*) AS n FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts > a.ts AND b.ts <= a.ts + INTERVAL 10 HOUR WHERE a.event_type = (SELECT min(event_type) FROM events) GROUP BY 1")
def join_interval_events(spark, sf):
    """Events of a user in the ten hours after one of a given type: by user and hour cell, then the exact bounds."""
    ev = load_table(spark, sf, "events", "event_id", "user_id", "ts", "event_type")
    first = ev.agg(F.min("event_type").alias("kind"))
    hour = lambda c: F.floor(F.unix_timestamp(F.col(c).cast("timestamp")) / 36000)
    a = ev.join(F.broadcast(first), F.col("event_type") == F.col("kind")).select(F.col("event_id").alias("error_id"), "user_id", F.col("ts").alias("start"), hour("ts").alias("h"))
    a = a.withColumn("cell", F.explode(F.array("h", F.col("h") + 1)))
    b = ev.select("user_id", "ts", hour("ts").alias("cell"))
    return a.join(b, ["user_id", "cell"]).where((F.col("ts") > F.col("start")) & (F.col("ts") <= F.col("start") + F.expr("interval 10 hours"))).groupBy("error_id").agg(n())


@query("join_asof_events", """SELECT a.event_id, (SELECT max(b.event_id) FROM events b WHERE b.user_id = a.user_id AND b.event_type <> a.event_type AND b.event_id < a.event_id) AS before FROM events a WHERE a.event_type = (SELECT min(event_type) FROM events)""")
def join_asof_events(spark, sf):
    """The last earlier event of another type, for each event of one type: one window, no join."""
    ev = load_table(spark, sf, "events", "event_id", "user_id", "event_type")
    kind = F.broadcast(ev.agg(F.min("event_type").alias("kind")))
    w = Window.partitionBy("user_id").orderBy("event_id").rowsBetween(Window.unboundedPreceding, -1)
    other = F.max(F.when(F.col("event_type") != F.col("kind"), F.col("event_id"))).over(w)
    return ev.join(kind).withColumn("before", other).where("event_type = kind").select("event_id", "before")


query("join_self_supplier", "SELECT a.s_nationkey, count(*) AS n FROM supplier a JOIN supplier b ON a.s_nationkey = b.s_nationkey AND a.s_suppkey < b.s_suppkey GROUP BY 1", ("supplier", "s_suppkey", "s_nationkey"))(lambda s: s.alias("a").join(s.alias("b"), F.expr("a.s_nationkey = b.s_nationkey and a.s_suppkey < b.s_suppkey")).groupBy("a.s_nationkey").agg(n()))
def _salted(o: DataFrame, li: DataFrame, salts: int = 8) -> DataFrame:
    """A hot order's lines are dealt over so many tasks, and its order is repeated for each."""
    a = o.withColumn("salt", F.explode(F.sequence(F.lit(0), F.lit(salts - 1))))
    b = li.withColumn("salt2", F.pmod(F.xxhash64("l_suppkey", "l_quantity"), F.lit(salts)).cast("int"))
    return a.join(b, on_order() & (F.col("salt") == F.col("salt2"))).groupBy("o_orderpriority").agg(n())


query("join_salted", JOINED, O2, L2)(_salted)


@query("lateral_topk", "SELECT o_orderkey, l_quantity FROM (SELECT o_orderkey, l_quantity, row_number() OVER (PARTITION BY o_orderkey ORDER BY l_quantity DESC) AS r FROM orders JOIN lineitem ON o_orderkey = l_orderkey) WHERE r <= 2")
def lateral_topk(spark, sf):
    """The two largest quantities of each order."""
    o, li = load_table(spark, sf, "orders", "o_orderkey"), load_table(spark, sf, "lineitem", "l_orderkey", "l_quantity")
    top = li.groupBy("l_orderkey").agg(F.slice(F.reverse(F.array_sort(F.collect_list("l_quantity"))), 1, 2).alias("q"))
    return o.join(top, F.col("o_orderkey") == F.col("l_orderkey")).select("o_orderkey", F.explode("q").alias("l_quantity"))


# ---- aggregations ---------------------------------------------------------------------------------------------

query("agg_pricing_summary", "SELECT l_returnflag, l_linestatus, CAST(sum(l_quantity) AS DOUBLE) AS qty, round(avg(l_discount), 6) AS disc, count(*) AS n FROM lineitem WHERE l_shipdate <= TIMESTAMP '1998-09-02' GROUP BY 1, 2", LI)(lambda li: li.where(F.col("l_shipdate") <= F.lit("1998-09-02").cast("timestamp_ntz")).groupBy("l_returnflag", "l_linestatus").agg(F.sum("l_quantity").alias("qty"), F.round(F.avg("l_discount"), 6).alias("disc"), n()))
query("agg_sort_based", "SELECT o_custkey, min(o_orderpriority) AS first, max(o_orderpriority) AS last FROM orders GROUP BY 1", ORD)(lambda o: o.groupBy("o_custkey").agg(F.min("o_orderpriority").alias("first"), F.max("o_orderpriority").alias("last")))
query("agg_moments", "SELECT event_type, min(value) AS low, max(value) AS high, round(avg(value), 6) AS mean, round(var_samp(value), 4) AS var, round(stddev_pop(value), 6) AS std FROM events GROUP BY 1", EV)(lambda e: e.groupBy("event_type").agg(F.min("value").alias("low"), F.max("value").alias("high"), F.round(F.avg("value"), 6).alias("mean"), F.round(F.var_samp("value"), 4).alias("var"), F.round(F.stddev_pop("value"), 6).alias("std")))
query("agg_filtered", "SELECT o_orderstatus, count(*) FILTER (WHERE o_totalprice > 100000) AS n_high, count(*) AS n FROM orders GROUP BY 1", ORD)(lambda o: o.groupBy("o_orderstatus").agg(F.count_if(F.col("o_totalprice") > 100000).alias("n_high"), n()))
query("agg_count_distinct", "SELECT count(DISTINCT l_suppkey) AS suppliers FROM lineitem", LI)(lambda li: li.agg(F.count_distinct("l_suppkey").alias("suppliers")))
query("agg_multi_distinct", "SELECT l_returnflag, count(DISTINCT l_suppkey) AS s, count(DISTINCT l_partkey) AS p FROM lineitem GROUP BY 1", LI)(lambda li: li.groupBy("l_returnflag").agg(F.count_distinct("l_suppkey").alias("s"), F.count_distinct("l_partkey").alias("p")))
query("agg_sum_distinct", "SELECT l_returnflag, CAST(sum(DISTINCT l_linenumber) AS BIGINT) AS s FROM lineitem GROUP BY 1", LI)(lambda li: li.groupBy("l_returnflag").agg(F.sum_distinct("l_linenumber").alias("s")))


@query("agg_approx", "SELECT count(DISTINCT l_partkey) AS parts, true AS parts_near, CAST(quantile_disc(l_quantity, 0.5) AS DOUBLE) AS median FROM lineitem", LI)
def agg_approx(li):
    """Sketches of all rows beside the exact count of parts. Each is an aggregation of its own: beside a distinct count, Spark would keep a sketch and a digest for every part."""
    parts = li.agg(F.count_distinct("l_partkey").alias("parts"))
    rough = li.agg(F.approx_count_distinct("l_partkey", 0.02).alias("a"), F.percentile_approx("l_quantity", 0.5, 100000).alias("median"))
    return parts.join(F.broadcast(rough)).select("parts", (F.abs(F.col("a") - F.col("parts")) <= 0.12 * F.col("parts")).alias("parts_near"), "median")


query("agg_grouping_sets", "SELECT r_name, n_name, count(*) AS n FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY GROUPING SETS ((r_name, n_name), (r_name), ())", ("customer", "c_nationkey", "c_mktsegment"), ("nation", "n_nationkey", "n_name", "n_regionkey"), ("region", "r_regionkey", "r_name"))(lambda c, na, r: _places(c, na, r).groupingSets([[F.col("r_name"), F.col("n_name")], [F.col("r_name")], []], "r_name", "n_name").agg(n()).select("r_name", "n_name", "n"))
query("agg_rollup", "SELECT r_name, c_mktsegment, count(*) AS n FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY ROLLUP (r_name, c_mktsegment)", ("customer", "c_nationkey", "c_mktsegment"), ("nation", "n_nationkey", "n_name", "n_regionkey"), ("region", "r_regionkey", "r_name"))(lambda c, na, r: _places(c, na, r).rollup("r_name", "c_mktsegment").agg(n()))
query("agg_cube", "SELECT r_name, c_mktsegment, count(*) AS n FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY CUBE (r_name, c_mktsegment)", ("customer", "c_nationkey", "c_mktsegment"), ("nation", "n_nationkey", "n_name", "n_regionkey"), ("region", "r_regionkey", "r_name"))(lambda c, na, r: _places(c, na, r).cube("r_name", "c_mktsegment").agg(n()))


def _places(c: DataFrame, na: DataFrame, r: DataFrame) -> DataFrame:
    return c.join(F.broadcast(na), c.c_nationkey == na.n_nationkey).join(F.broadcast(r), na.n_regionkey == r.r_regionkey)


query("pivot_events", "SELECT user_id, count(*) FILTER (WHERE event_type = 'click') AS click, count(*) FILTER (WHERE event_type = 'view') AS view FROM events GROUP BY 1", EV)(lambda e: e.groupBy("user_id").pivot("event_type", ["click", "view"]).agg(n()).na.fill(0))
query("unpivot_pixels", "SELECT o_orderkey, 'key' AS what, o_custkey AS v FROM orders UNION ALL SELECT o_orderkey, 'day', CAST(epoch(o_orderdate)::BIGINT // 86400 AS BIGINT) FROM orders", ORD)(lambda o: o.select("o_orderkey", F.col("o_custkey").alias("key"), F.floor(F.unix_timestamp(F.col("o_orderdate").cast("timestamp")) / 86400).alias("day")).unpivot("o_orderkey", ["key", "day"], "what", "v"))
query("collect_sorted", "SELECT o_custkey, array_to_string(list_sort(list(o_orderkey)), ',') AS keys FROM orders GROUP BY 1", ORD)(lambda o: o.groupBy("o_custkey").agg(F.array_join(F.array_sort(F.collect_list("o_orderkey")).cast("array<string>"), ",").alias("keys")))
query("listagg_roles", "SELECT conv_id, string_agg(role, '>' ORDER BY turn) AS roles FROM conversations GROUP BY 1", ("conversations", "conv_id", "turn", "role"))(lambda c: c.groupBy("conv_id").agg(F.array_join(F.transform(F.array_sort(F.collect_list(F.struct("turn", "role"))), lambda x: x["role"]), ">").alias("roles")))
query("agg_arg_extreme", "SELECT o_custkey, arg_max(o_orderkey, struct_pack(a := o_totalprice, b := o_orderkey)) AS best, median(o_totalprice) AS mid FROM orders GROUP BY 1", ORD)(lambda o: o.groupBy("o_custkey").agg(F.max_by("o_orderkey", F.struct("o_totalprice", "o_orderkey")).alias("best"), F.median("o_totalprice").alias("mid")))
ORACLES["agg_arg_extreme"] = "SELECT o_custkey, o_orderkey AS best, mid FROM (SELECT *, row_number() OVER (PARTITION BY o_custkey ORDER BY o_totalprice DESC, o_orderkey DESC) AS r, median(o_totalprice) OVER (PARTITION BY o_custkey) AS mid FROM orders) WHERE r = 1"
query("agg_having", "SELECT o_custkey, count(*) AS n FROM orders GROUP BY 1 HAVING count(*) > 12", ORD)(lambda o: o.groupBy("o_custkey").agg(n()).where("n > 12"))
query("agg_bool", "SELECT o_custkey, bool_and(o_totalprice > 1000) AS all_over, bool_or(o_orderstatus = 'P') AS some FROM orders GROUP BY 1", ORD)(lambda o: o.groupBy("o_custkey").agg(F.bool_and(F.col("o_totalprice") > 1000).alias("all_over"), F.bool_or(F.col("o_orderstatus") == "P").alias("some")))

# ---- windows --------------------------------------------------------------------------------------------------

def by_customer() -> WindowSpec:
    return Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey")


OW = "OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey)"
query("win_row_number", f"SELECT o_orderkey, CAST(row_number() {OW} AS INTEGER) AS r FROM orders", ORD)(lambda o: o.select("o_orderkey", F.row_number().over(by_customer()).alias("r")))
query("win_rank_dense", "SELECT o_orderkey, CAST(rank() OVER w AS INTEGER) AS r, CAST(dense_rank() OVER w AS INTEGER) AS d FROM orders WINDOW w AS (PARTITION BY o_custkey ORDER BY o_orderpriority)", ORD)(lambda o: (lambda w: o.select("o_orderkey", F.rank().over(w).alias("r"), F.dense_rank().over(w).alias("d")))(Window.partitionBy("o_custkey").orderBy("o_orderpriority")))
query("win_ntile", f"SELECT o_orderkey, CAST(ntile(4) {OW} AS INTEGER) AS q FROM orders", ORD)(lambda o: o.select("o_orderkey", F.ntile(4).over(by_customer()).alias("q")))
query("win_percent_rank", f"SELECT o_orderkey, round(percent_rank() {OW}, 6) AS p, round(cume_dist() {OW}, 6) AS c FROM orders", ORD)(lambda o: o.select("o_orderkey", F.round(F.percent_rank().over(by_customer()), 6).alias("p"), F.round(F.cume_dist().over(by_customer()), 6).alias("c")))
def by_user() -> WindowSpec:
    return Window.partitionBy("user_id").orderBy("event_id")


query("win_lag_lead", "SELECT event_id, lag(event_type) OVER w AS before, lead(event_type, 2, 'none') OVER w AS later FROM events WINDOW w AS (PARTITION BY user_id ORDER BY event_id)", EV)(lambda e: e.select("event_id", F.lag("event_type").over(by_user()).alias("before"), F.lead("event_type", 2, "none").over(by_user()).alias("later")))
query("win_first_last", "SELECT event_id, first_value(event_id) OVER w AS first, last_value(event_id) OVER (PARTITION BY user_id ORDER BY event_id ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING) AS last FROM events WINDOW w AS (PARTITION BY user_id ORDER BY event_id)", EV)(lambda e: e.select("event_id", F.first("event_id").over(by_user()).alias("first"), F.last("event_id").over(by_user().rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)).alias("last")))
query("win_nth", "SELECT event_id, nth_value(event_id, 2) OVER (PARTITION BY user_id ORDER BY event_id ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING) AS second FROM events", EV)(lambda e: e.select("event_id", F.nth_value("event_id", 2).over(by_user().rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)).alias("second")))
def cents() -> Column:
    return F.round(F.col("value") * 100).cast("long")


query("win_rows_running", "SELECT event_id, CAST(sum(CAST(round(value * 100) AS BIGINT)) OVER (PARTITION BY user_id ORDER BY event_id ROWS UNBOUNDED PRECEDING) AS BIGINT) AS s FROM events", EV)(lambda e: e.select("event_id", F.sum(cents()).over(by_user().rowsBetween(Window.unboundedPreceding, 0)).alias("s")))
query("win_rows_moving", "SELECT event_id, CAST(sum(CAST(round(value * 100) AS BIGINT)) OVER (PARTITION BY user_id ORDER BY event_id ROWS BETWEEN 2 PRECEDING AND 2 FOLLOWING) AS BIGINT) AS s FROM events", EV)(lambda e: e.select("event_id", F.sum(cents()).over(by_user().rowsBetween(-2, 2)).alias("s")))
query("win_range_value", "SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY event_id RANGE BETWEEN 100 PRECEDING AND CURRENT ROW) AS n FROM events", EV)(lambda e: e.select("event_id", F.count(F.lit(1)).over(by_user().rangeBetween(-100, 0)).alias("n")))
query("win_range_interval", "SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY ts RANGE BETWEEN INTERVAL 1 DAY PRECEDING AND CURRENT ROW) AS n FROM events")(lambda spark, sf: spark.sql("SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY ts RANGE BETWEEN INTERVAL '1' DAY PRECEDING AND CURRENT ROW) AS n FROM {e}", e=load_table(spark, sf, "events", "event_id", "user_id", "ts")))
query("win_share_of_total", "SELECT s_suppkey, round(abs(s_acctbal) / sum(abs(s_acctbal)) OVER (PARTITION BY s_nationkey), 6) AS share FROM supplier", ("supplier", "s_suppkey", "s_nationkey", "s_acctbal"))(lambda s: s.select("s_suppkey", F.round(F.abs("s_acctbal") / F.sum(F.abs("s_acctbal")).over(Window.partitionBy("s_nationkey")), 6).alias("share")))

# ---- order, limits, sets, subqueries --------------------------------------------------------------------------

query("sort_multi_key", "SELECT o_orderkey, o_totalprice FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 100", ORD)(lambda o: o.orderBy(F.desc("o_totalprice"), "o_orderkey").limit(100).select("o_orderkey", "o_totalprice"))
query("topk_global", "SELECT c_custkey, c_acctbal FROM customer ORDER BY c_acctbal DESC, c_custkey LIMIT 10", ("customer", "c_custkey", "c_acctbal"))(lambda c: c.orderBy(F.desc("c_acctbal"), "c_custkey").limit(10))
query("topk_per_group", "SELECT o_custkey, o_orderkey FROM (SELECT *, row_number() OVER (PARTITION BY o_custkey ORDER BY o_totalprice DESC, o_orderkey) AS r FROM orders) WHERE r <= 3", ORD)(lambda o: o.withColumn("r", F.row_number().over(Window.partitionBy("o_custkey").orderBy(F.desc("o_totalprice"), "o_orderkey"))).where("r <= 3").select("o_custkey", "o_orderkey"))
query("limit_offset", "SELECT o_orderkey FROM orders ORDER BY o_orderkey LIMIT 10 OFFSET 25", ORD)(lambda o: o.orderBy("o_orderkey").offset(25).limit(10).select("o_orderkey"))
query("nulls_first_last", "SELECT o_orderkey FROM orders LEFT JOIN (SELECT DISTINCT l_orderkey FROM lineitem) ON o_orderkey = l_orderkey ORDER BY l_orderkey NULLS FIRST, o_orderkey LIMIT 20", O2, L2)(lambda o, li: o.join(li.select("l_orderkey").distinct(), on_order(), "left").orderBy(F.asc_nulls_first("l_orderkey"), "o_orderkey").limit(20).select("o_orderkey"))
#: Two whole tables of keys that overlap and differ: orders repeat theirs, and there are more customers than suppliers.
A, B = "SELECT o_custkey AS k FROM orders", "SELECT s_suppkey AS k FROM supplier"


def _keys(spark, sf):
    return load_table(spark, sf, "orders", "o_custkey").select(F.col("o_custkey").alias("k")), load_table(spark, sf, "supplier", "s_suppkey").select(F.col("s_suppkey").alias("k"))


for _name, _op, _fn in (("set_union_all", "UNION ALL", "union"), ("set_intersect", "INTERSECT", "intersect"), ("set_except", "EXCEPT", "subtract"), ("set_except_all", "EXCEPT ALL", "exceptAll"), ("set_intersect_all", "INTERSECT ALL", "intersectAll")):
    query(_name, f"{A} {_op} {B}")(lambda spark, sf, f=_fn: (lambda a, b: getattr(a, f)(b))(*_keys(spark, sf)))
query("set_union_distinct", f"{A} UNION {B}")(lambda spark, sf: (lambda a, b: a.union(b).distinct())(*_keys(spark, sf)))
query("union_by_name", "SELECT n_name AS name, n_regionkey AS region FROM nation UNION ALL SELECT r_name, NULL FROM region", ("nation", "n_name", "n_regionkey"), ("region", "r_name"))(lambda na, r: na.select(F.col("n_regionkey").alias("region"), F.col("n_name").alias("name")).unionByName(r.select(F.col("r_name").alias("name")), allowMissingColumns=True))


def sql_query(name: str, spark_sql: str, oracle: str | None = None, **named):
    """A query in Spark's SQL over named tables."""
    ORACLES[name] = oracle or spark_sql.replace("{", "").replace("}", "")
    QUERIES[name] = lambda spark, sf: spark.sql(spark_sql, **{t: load_table(spark, sf, t) for t in COUNTED if "{" + t + "}" in spark_sql})


sql_query("subq_scalar", "SELECT o_orderkey FROM {orders} WHERE o_totalprice > (SELECT avg(o_totalprice) FROM {orders})")
sql_query("subq_exists", "SELECT c_custkey FROM {customer} WHERE EXISTS (SELECT 1 FROM {orders} WHERE o_custkey = c_custkey AND o_orderstatus = 'P')")
sql_query("subq_in", "SELECT c_custkey FROM {customer} WHERE c_custkey NOT IN (SELECT o_custkey FROM {orders} WHERE o_orderstatus = 'F')")
sql_query("subq_correlated", "SELECT c_custkey, (SELECT count(*) FROM {orders} WHERE o_custkey = c_custkey) AS n FROM {customer}")
sql_query("cte_chain", "WITH a AS (SELECT o_custkey, count(*) AS n FROM {orders} GROUP BY 1), b AS (SELECT n, count(*) AS customers FROM a GROUP BY 1) SELECT * FROM b")
sql_query("cte_recursive_hops", "WITH RECURSIVE h(k, hops) AS (SELECT CAST(0 AS BIGINT), 0 UNION ALL SELECT k * 2 + 1, hops + 1 FROM h WHERE hops < 6) SELECT * FROM h")
sql_query("sql_pipe_syntax", "FROM {orders} |> WHERE o_orderstatus = 'O' |> AGGREGATE count(*) AS n GROUP BY o_orderpriority", "SELECT o_orderpriority, count(*) AS n FROM orders WHERE o_orderstatus = 'O' GROUP BY 1")


@query("sql_udtf_call", "SELECT CAST(0 AS BIGINT) AS y, unnest(range(0, 9, 2)) AS x")
def sql_udtf_call(spark, sf):
    from pixelmill.functions import sqlfuncs

    sqlfuncs.register(spark)
    return spark.sql("SELECT y, x FROM sliding_windows(4, 12, 4, 4, 2)")


query("udtf_windows", ORACLES["sql_udtf_call"])(sql_udtf_call)

# ---- functions ------------------------------------------------------------------------------------------------

DOC = ("documents", "doc_id", "text", "lang")
query("str_tokens", "SELECT doc_id, CAST(len(list_filter(string_split_regex(lower(text), '[^a-z]+'), lambda x: x <> '')) AS INTEGER) AS n FROM documents", DOC)(lambda d: d.select("doc_id", F.size(F.filter(F.split(F.lower("text"), "[^a-z]+"), lambda x: x != "")).alias("n")))
query("str_regex_extract", "SELECT page_id, regexp_extract(url, '^https?://([^/?#]*)', 1) AS host FROM pages", ("pages", "page_id", "url"))(lambda p: p.select("page_id", F.regexp_extract("url", "^https?://([^/?#]*)", 1).alias("host")))
query("str_levenshtein", "SELECT a.n_name AS a, b.n_name AS b, CAST(levenshtein(a.n_name, b.n_name) AS INTEGER) AS d FROM nation a JOIN nation b ON a.n_nationkey < b.n_nationkey", ("nation", "n_nationkey", "n_name"))(lambda na: na.alias("a").join(na.alias("b"), F.expr("a.n_nationkey < b.n_nationkey")).select(F.col("a.n_name").alias("a"), F.col("b.n_name").alias("b"), F.levenshtein("a.n_name", "b.n_name").alias("d")))
query("str_clean", "SELECT c_custkey, upper(trim(substr(c_name, 1, 8))) || '-' || lower(c_mktsegment) AS tag, CAST(length(c_name) AS INTEGER) AS n FROM customer", ("customer", "c_custkey", "c_name", "c_mktsegment"))(lambda c: c.select("c_custkey", F.concat(F.upper(F.trim(F.substring("c_name", 1, 8))), F.lit("-"), F.lower("c_mktsegment")).alias("tag"), F.length("c_name").alias("n")))
query("date_trunc_month", "SELECT date_trunc('month', o_orderdate) AS m, count(*) AS n FROM orders GROUP BY 1", ORD)(lambda o: o.groupBy(F.date_trunc("month", "o_orderdate").cast("timestamp_ntz").alias("m")).agg(n()))
ORACLES["date_trunc_month"] = "SELECT CAST(date_trunc('month', o_orderdate) AS TIMESTAMP) AS m, count(*) AS n FROM orders GROUP BY 1"
query("date_diff_week", "SELECT CAST(floor(date_diff('day', DATE '1995-01-01', CAST(o_orderdate AS DATE)) / 7.0) AS BIGINT) AS w, count(*) AS n FROM orders GROUP BY 1", ORD)(lambda o: o.groupBy(F.floor(F.datediff(F.col("o_orderdate").cast("date"), F.lit("1995-01-01").cast("date")) / 7).alias("w")).agg(n()))
query("date_parts", "SELECT CAST(year(o_orderdate) AS INTEGER) AS y, CAST(quarter(o_orderdate) AS INTEGER) AS q, count(*) AS n FROM orders GROUP BY 1, 2", ORD)(lambda o: o.groupBy(F.year("o_orderdate").alias("y"), F.quarter("o_orderdate").alias("q")).agg(n()))
query("math_mix", "SELECT l_orderkey, l_linenumber, l_partkey, l_suppkey, round(sqrt(l_quantity) + ln(1 + l_extendedprice) + power(l_discount, 2), 6) AS x, CAST(l_orderkey % 7 AS BIGINT) AS m, greatest(l_discount, l_tax) AS g FROM lineitem", LI)(lambda li: li.select("l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", F.round(F.sqrt("l_quantity") + F.log(1 + F.col("l_extendedprice")) + F.pow("l_discount", F.lit(2)), 6).alias("x"), F.pmod("l_orderkey", F.lit(7)).alias("m"), F.greatest("l_discount", "l_tax").alias("g")))
PX = "WITH p AS (SELECT vec_id, unnest(range(64)) AS i, embedding FROM embeddings), q AS (SELECT vec_id, i, CAST(floor((CAST(embedding[i + 1] AS DOUBLE) + 1) * 127.5) AS BIGINT) AS v FROM p)"
query("arr_norm", f"{PX} SELECT vec_id, CAST(sum(v * v) AS BIGINT) AS ss FROM q GROUP BY 1", EMB)(lambda e: e.select("vec_id", F.aggregate(quantise(F.col("embedding")), F.lit(0).cast("long"), lambda a, x: a + x * x).alias("ss")))
query("arr_dot_product", f"{PX} SELECT a.vec_id, CAST(sum(a.v * b.v) AS BIGINT) AS dot FROM q a JOIN q b ON a.i = b.i AND b.vec_id = 0 GROUP BY 1", EMB)(lambda e: (lambda v: v.join(F.broadcast(v.where("vec_id = 0").select(F.col("v").alias("w")))).select("vec_id", F.aggregate(F.zip_with("v", "w", lambda a, b: a * b), F.lit(0).cast("long"), lambda a, x: a + x).alias("dot")))(e.select("vec_id", quantise(F.col("embedding")).alias("v"))))
query("arr_slice_patches", f"{PX} SELECT vec_id, CAST(i // 8 AS INTEGER) AS patch, CAST(max(v) AS BIGINT) AS top FROM q GROUP BY 1, 2", EMB)(lambda e: e.select("vec_id", quantise(F.col("embedding")).alias("v")).select("vec_id", F.posexplode(F.transform(F.sequence(F.lit(0), F.lit(7)), lambda k: F.array_max(F.slice("v", k * 8 + 1, F.lit(8))))).alias("patch", "top")))
query("arr_explode", f"{PX} SELECT i % 8 AS x, count(*) AS n FROM q WHERE v > 127 GROUP BY 1", EMB)(lambda e: e.select(F.posexplode(quantise(F.col("embedding"))).alias("i", "v")).where("v > 127").groupBy((F.col("i") % 8).cast("long").alias("x")).agg(n()))
query("map_histogram", "SELECT user_id, event_type, count(*) AS n FROM events GROUP BY 1, 2", EV)(lambda e: e.groupBy("user_id", "event_type").agg(n()).groupBy("user_id").agg(F.map_from_entries(F.collect_list(F.struct("event_type", "n"))).alias("m")).select("user_id", F.explode("m").alias("event_type", "n")))
query("json_get", "SELECT event_id, CAST(json_extract_string(props, '$.k') AS BIGINT) AS k FROM events", EV)(lambda e: e.select("event_id", F.get_json_object("props", "$.k").cast("long").alias("k")))
query("json_struct", "SELECT CAST(json_extract_string(props, '$.k') AS BIGINT) AS k, count(*) AS n FROM events GROUP BY 1", EV)(lambda e: e.select(F.from_json("props", "k long")["k"].alias("k")).groupBy("k").agg(n()))
query("json_variant", "SELECT event_id, CAST(json_extract_string(props, '$.k') AS BIGINT) AS k FROM events", EV)(lambda e: e.select("event_id", F.variant_get(F.parse_json("props"), "$.k", "long").alias("k")))
query("struct_nest", "SELECT n_nationkey, n_name, n_regionkey + 1 AS region FROM nation", ("nation", "n_nationkey", "n_name", "n_regionkey"))(lambda na: na.select(F.struct("n_nationkey", "n_name", "n_regionkey").alias("s")).select(F.col("s").withField("region", F.col("s.n_regionkey") + 1).dropFields("n_regionkey").alias("s")).select("s.*"))
query("hash_md5_bucket", "SELECT o_orderkey, CAST(('0x' || substr(md5(CAST(o_orderkey AS VARCHAR)), 1, 8)) AS BIGINT) % 64 AS bucket FROM orders", ORD)(lambda o: o.select("o_orderkey", (F.conv(F.substring(F.md5(F.col("o_orderkey").cast("string")), 1, 8), 16, 10).cast("long") % 64).alias("bucket")))
query("bin_base64", "SELECT n_name, base64(CAST(n_name AS BLOB)) AS b, lower(hex(CAST(n_name AS BLOB))) AS h FROM nation", ("nation", "n_name"))(lambda na: na.select("n_name", F.base64(F.col("n_name").cast("binary")).alias("b"), F.lower(F.hex(F.col("n_name").cast("binary"))).alias("h")))
query("sample_hash", "SELECT count(*) AS n FROM orders WHERE (o_orderkey * 2654435761) % 100 < 10", ORD)(lambda o: o.where(F.pmod(F.col("o_orderkey") * 2654435761, F.lit(100)) < 10).agg(n()))


def within(sampled, total, share: float):
    """Whether a sample's size is within six standard deviations of its expectation; what is drawn isn't the same in two engines, but this is."""
    return F.abs(sampled - total * share) <= 6 * F.sqrt(total * (share * (1 - share)))


query("sample_bernoulli", "SELECT count(*) AS n, true AS fits FROM orders", ORD)(lambda o: o.sample(0.1, seed=7).agg(F.count(F.lit(1)).alias("k")).join(F.broadcast(o.agg(n()))).select("n", within(F.col("k"), F.col("n"), 0.1).alias("fits")))


@query("sample_stratified", "SELECT o_orderstatus, count(*) AS n, true AS fits FROM orders GROUP BY 1")
def sample_stratified(spark, sf):
    """A tenth of the finished orders, a fifth of the open ones and none of the others."""
    o, shares = load_table(spark, sf, "orders", "o_orderstatus"), {"F": 0.1, "O": 0.2}
    drawn = o.sampleBy("o_orderstatus", shares, seed=7).groupBy("o_orderstatus").agg(F.count(F.lit(1)).alias("k"))
    share = F.coalesce(*(F.when(F.col("o_orderstatus") == s, F.lit(x)) for s, x in shares.items()), F.lit(0.0))
    return o.groupBy("o_orderstatus").agg(n()).join(drawn, "o_orderstatus", "left").select("o_orderstatus", "n", within(F.coalesce("k", F.lit(0)), F.col("n"), share).alias("fits"))


def near(estimate, exact, share: float):
    return F.abs(estimate - exact) <= exact * share


@query("agg_sketches", "SELECT count(DISTINCT l_partkey) AS parts, true AS parts_near, true AS median_near FROM lineitem")
def agg_sketches(spark, sf):
    """Sketches against exact values: distinct parts within a tenth, and a median whose rank is within a twentieth of the middle."""
    li = load_table(spark, sf, "lineitem", "l_partkey", "l_quantity")
    made = li.agg(F.hll_sketch_estimate(F.hll_sketch_agg("l_partkey")).alias("sketched"), F.expr("kll_sketch_get_quantile_double(kll_sketch_agg_double(l_quantity), 0.5d)").alias("median"))
    exact = li.join(F.broadcast(made)).groupBy("sketched", "median").agg(F.count_distinct("l_partkey").alias("parts"), n(), F.count_if(F.col("l_quantity") < F.col("median")).alias("below"), F.count_if(F.col("l_quantity") <= F.col("median")).alias("upto"))
    return exact.select("parts", near(F.col("sketched"), F.col("parts"), 0.1).alias("parts_near"), ((F.col("below") <= 0.55 * F.col("n")) & (F.col("upto") >= 0.45 * F.col("n"))).alias("median_near"))


@query("udf_scalar", "SELECT n_name, reverse(n_name) AS r FROM nation")
def udf_scalar(spark, sf):
    back = F.udf(lambda s: s[::-1] if s is not None else None, T.StringType())
    return load_table(spark, sf, "nation", "n_name").select("n_name", back("n_name").alias("r"))


@query("udf_pandas", "SELECT o_orderkey, CAST(round(o_totalprice * 100) AS BIGINT) * 11 // 10 AS p FROM orders")
def udf_pandas(spark, sf):
    """Prices in cents, a tenth up: whole numbers, as products of doubles meet ties that engines round apart."""

    @F.pandas_udf("long")
    def raised(x: pd.Series) -> pd.Series:
        return x * 11 // 10

    return load_table(spark, sf, "orders", "o_orderkey", "o_totalprice").select("o_orderkey", raised(F.round(F.col("o_totalprice") * 100).cast("long")).alias("p"))


@query("udaf_geomean", "SELECT event_type, round(exp(avg(ln(1 + value))), 6) AS g FROM events GROUP BY 1")
def udaf_geomean(spark, sf):
    import numpy as np
    @F.pandas_udf("double")
    def geomean(x: pd.Series) -> float:
        return float(np.exp(np.log1p(x).mean()))

    return load_table(spark, sf, "events", "event_type", "value").groupBy("event_type").agg(F.round(geomean("value"), 6).alias("g"))


@query("udaf_vector_sum", "WITH p AS (SELECT label, unnest(range(64)) AS i, embedding FROM embeddings) SELECT label, CAST(i AS INTEGER) AS dim, round(sum(CAST(embedding[i + 1] AS DOUBLE)), 6) AS s FROM p GROUP BY 1, 2")
def udaf_vector_sum(spark, sf):
    """Vectors added up in the JVM, combined before the shuffle."""
    from pyspark.ml.functions import array_to_vector, vector_to_array
    from pyspark.ml.stat import Summarizer

    e = load_table(spark, sf, "embeddings", "label", "embedding").select("label", array_to_vector("embedding").alias("v"))
    sums = e.groupBy("label").agg(Summarizer.sum(F.col("v")).alias("s"))
    return sums.select("label", F.posexplode(vector_to_array("s")).alias("dim", "s")).select("label", "dim", F.round("s", 6).alias("s"))


@query("cogroup_shift", "SELECT label, abs(count(*) FILTER (WHERE vec_id % 2 = 0) - count(*) FILTER (WHERE vec_id % 2 = 1)) AS gap FROM embeddings GROUP BY 1")
def cogroup_shift(spark, sf):
    e = load_table(spark, sf, "embeddings", "vec_id", "label")
    a, b = e.where("vec_id % 2 = 0").groupBy("label"), e.where("vec_id % 2 = 1").groupBy("label")
    return a.cogroup(b).applyInPandas(lambda k, x, y: pd.DataFrame({"label": [k[0]], "gap": [abs(len(x) - len(y))]}), "label int, gap long")


def bucketed(df: DataFrame, name: str, key: str, buckets: int) -> DataFrame:
    """df as a table of buckets: joins on the key of two such tables need no exchange."""
    df.write.bucketBy(buckets, key).sortBy(key).mode("overwrite").saveAsTable(name)
    return df.sparkSession.table(name)


def stored(df: DataFrame) -> DataFrame:
    return written(df)
