"""Queries with the relational operators that users of the sketches need around them."""

from __future__ import annotations

from pyspark.sql import Window
from pyspark.sql import functions as F

from sketchpress.functions.keys import assign_device
from sketchpress.operators import compress, sketches
from sketchpress.operators.evaluate import Try
from sketchpress.plans import sql
from sketchpress.plans.core import query
from sketchpress.sources import streams
from sketchpress.sources.shared import shared_path
from sketchpress.sources.tables import read_clustered, read_text_table, table, write_clustered
from sketchpress.spec import CompressSpec, SketchSpec

_SENT_KEYS = f"SELECT grp, key, count(*)::BIGINT AS f FROM (SELECT key, (('0x' || substr(md5('d' || chr(31) || key), 1, 8))::BIGINT % 8)::INTEGER AS grp FROM ({streams.FIVE_SQL})) GROUP BY ALL"
_SENT_SQL = f"SELECT width AS counters, (comp_error + (SELECT 3 * sum(f) FROM ({_SENT_KEYS}) WHERE grp = 3))::DOUBLE AS total FROM ({sql.evaluated(_SENT_KEYS, [Try('ic', 1 << 11, 8, 2, iters=2)], by='device')}) WHERE device = 3"


@query("SELECT l_orderkey, l_partkey, l_quantity FROM lineitem WHERE l_shipdate >= TIMESTAMP '1995-01-01' AND l_quantity BETWEEN 10 AND 20 AND l_returnflag IN ('A', 'R')")
def scan_filter_project(spark, d):
    rows = table(spark, d, "lineitem").where("l_shipdate >= timestamp '1995-01-01' and l_quantity between 10 and 20 and l_returnflag in ('A', 'R')")
    return rows.select("l_orderkey", "l_partkey", "l_quantity")


@query("SELECT n_name, count(*)::BIGINT AS items, sum(l_quantity::BIGINT)::BIGINT AS quantity FROM lineitem JOIN supplier ON l_suppkey = s_suppkey JOIN nation ON s_nationkey = n_nationkey GROUP BY n_name")
def join_inner(spark, d):
    rows = table(spark, d, "lineitem").join(table(spark, d, "supplier"), F.col("l_suppkey") == F.col("s_suppkey")).join(table(spark, d, "nation"), F.col("s_nationkey") == F.col("n_nationkey"))
    return rows.groupBy("n_name").agg(F.count("*").alias("items"), F.sum(F.col("l_quantity").cast("long")).alias("quantity"))


@query("SELECT c_custkey, count(o_orderkey)::BIGINT AS orders FROM customer LEFT JOIN orders ON o_custkey = c_custkey GROUP BY c_custkey")
def join_left(spark, d):
    rows = table(spark, d, "customer").join(table(spark, d, "orders"), F.col("o_custkey") == F.col("c_custkey"), "left")
    return rows.groupBy("c_custkey").agg(F.count("o_orderkey").alias("orders"))


@query("SELECT p_partkey FROM part WHERE p_partkey IN (SELECT l_partkey FROM lineitem WHERE l_quantity > 45)")
def join_semi(spark, d):
    sold = table(spark, d, "lineitem").where("l_quantity > 45")
    return table(spark, d, "part").join(sold, F.col("l_partkey") == F.col("p_partkey"), "left_semi").select("p_partkey")


@query("SELECT c_custkey FROM customer WHERE NOT EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey AND o_totalprice > 200000)")
def join_anti(spark, d):
    large = table(spark, d, "orders").where("o_totalprice > 200000")
    return table(spark, d, "customer").join(large, F.col("o_custkey") == F.col("c_custkey"), "left_anti").select("c_custkey")


@query("SELECT r_name, k::INTEGER AS device FROM region CROSS JOIN range(8) t(k)")
def join_cross(spark, d):
    return table(spark, d, "region").crossJoin(F.broadcast(spark.range(8))).select("r_name", F.col("id").cast("int").alias("device"))


@query("SELECT n_nationkey, r_regionkey FROM nation JOIN region ON n_nationkey BETWEEN r_regionkey AND r_regionkey + 3")
def join_range(spark, d):
    """Counters within a region of clusters, as the candidates of an indicator of two bits."""
    near = F.col("n_nationkey").between(F.col("r_regionkey"), F.col("r_regionkey") + 3)
    return table(spark, d, "nation").join(F.broadcast(table(spark, d, "region")), near).select("n_nationkey", "r_regionkey")


@query("SELECT b.event_id, (SELECT max(a.event_id) FROM events a WHERE a.user_id = b.user_id AND a.event_type = 'view' AND (a.ts < b.ts OR (a.ts = b.ts AND a.event_id < b.event_id))) AS view_id FROM events b WHERE b.event_type = 'purchase'")
def join_asof(spark, d):
    """For each purchase, the user's latest earlier view: one window over both, no join."""
    before = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(Window.unboundedPreceding, -1)
    last = F.max(F.when(F.col("event_type") == "view", F.col("event_id"))).over(before)
    return table(spark, d, "events").withColumn("view_id", last).where("event_type = 'purchase'").select("event_id", "view_id")


@query("SELECT a.event_id AS first_id, b.event_id AS next_id FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts > a.ts AND b.ts <= a.ts + INTERVAL 2 HOUR")
def join_interval(spark, d):
    a = table(spark, d, "events").select("user_id", F.col("ts").alias("t1"), F.col("event_id").alias("first_id"))
    b = table(spark, d, "events").select("user_id", F.col("ts").alias("t2"), F.col("event_id").alias("next_id"))
    return a.join(b, "user_id").where("t2 > t1 and t2 <= t1 + interval 2 hours").select("first_id", "next_id")


@query("SELECT l_returnflag, l_linestatus, count(*)::BIGINT AS n FROM lineitem GROUP BY ROLLUP (l_returnflag, l_linestatus)")
def agg_rollup(spark, d):
    return table(spark, d, "lineitem").rollup("l_returnflag", "l_linestatus").agg(F.count("*").alias("n"))


@query("SELECT user_id, event_type, count(*)::BIGINT AS n FROM events GROUP BY CUBE (user_id, event_type)")
def agg_cube(spark, d):
    """The true count of every pattern of two attributes at once."""
    return table(spark, d, "events").cube("user_id", "event_type").agg(F.count("*").alias("n"))


@query("SELECT user_id, event_type, count(*)::BIGINT AS n FROM events GROUP BY GROUPING SETS ((user_id), (event_type))")
def agg_grouping_sets(spark, d):
    sets = table(spark, d, "events").groupingSets([["user_id"], ["event_type"]], "user_id", "event_type")
    return sets.agg(F.count("*").alias("n"))


@query("SELECT l_returnflag, count(DISTINCT l_partkey)::BIGINT AS parts FROM lineitem GROUP BY l_returnflag")
def agg_distinct(spark, d):
    return table(spark, d, "lineitem").groupBy("l_returnflag").agg(F.count_distinct("l_partkey").alias("parts"))


@query()
def approx_distinct(spark, d):
    return table(spark, d, "lineitem").groupBy("l_returnflag").agg(F.approx_count_distinct("l_partkey").alias("parts"))


@query("SELECT event_type, round(median(value), 6) AS median_value, count(*) FILTER (value > 50)::BIGINT AS large FROM events GROUP BY event_type".replace("(value > 50)::BIGINT", "(WHERE value > 50)::BIGINT"))
def agg_median(spark, d):
    return table(spark, d, "events").groupBy("event_type").agg(F.round(F.median("value"), 6).alias("median_value"), F.count_if(F.col("value") > 50).alias("large"))


@query("SELECT o_orderkey, rank() OVER w AS r, dense_rank() OVER w AS dr FROM orders WINDOW w AS (PARTITION BY o_custkey ORDER BY o_orderdate)")
def win_rank(spark, d):
    w = Window.partitionBy("o_custkey").orderBy("o_orderdate")
    return table(spark, d, "orders").select("o_orderkey", F.rank().over(w).alias("r"), F.dense_rank().over(w).alias("dr"))


@query("SELECT event_id, lag(event_id) OVER w AS before, lead(event_id) OVER w AS after FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)")
def win_lag(spark, d):
    w = Window.partitionBy("user_id").orderBy("ts", "event_id")
    return table(spark, d, "events").select("event_id", F.lag("event_id").over(w).alias("before"), F.lead("event_id").over(w).alias("after"))


@query("SELECT event_type, day, sum(n) OVER (PARTITION BY event_type ORDER BY day)::BIGINT AS upto FROM (SELECT event_type, ts::DATE AS day, count(*) AS n FROM events GROUP BY ALL)")
def win_running(spark, d):
    days = table(spark, d, "events").groupBy("event_type", F.to_date("ts").alias("day")).agg(F.count("*").alias("n"))
    return days.select("event_type", "day", F.sum("n").over(Window.partitionBy("event_type").orderBy("day")).alias("upto"))


@query("SELECT c_custkey, ntile(4) OVER (PARTITION BY c_nationkey ORDER BY c_acctbal, c_custkey)::INTEGER AS quarter FROM customer")
def win_ntile(spark, d):
    return table(spark, d, "customer").select("c_custkey", F.ntile(4).over(Window.partitionBy("c_nationkey").orderBy("c_acctbal", "c_custkey")).alias("quarter"))


@query("SELECT c_custkey, count(*) OVER (PARTITION BY c_mktsegment ORDER BY c_nationkey RANGE BETWEEN 2 PRECEDING AND 2 FOLLOWING)::BIGINT AS near FROM customer")
def win_range_frame(spark, d):
    w = Window.partitionBy("c_mktsegment").orderBy("c_nationkey").rangeBetween(-2, 2)
    return table(spark, d, "customer").select("c_custkey", F.count("*").over(w).alias("near"))


@query("SELECT l_partkey, count(*)::BIGINT AS n FROM lineitem GROUP BY l_partkey ORDER BY n DESC, l_partkey LIMIT 10")
def topk(spark, d):
    """The ten parts most often sold."""
    return table(spark, d, "lineitem").groupBy("l_partkey").agg(F.count("*").alias("n")).orderBy(F.desc("n"), "l_partkey").limit(10)


@query("SELECT user_id FROM events WHERE event_type = 'view' UNION SELECT user_id FROM events WHERE event_type = 'purchase'")
def setop_union(spark, d):
    e = table(spark, d, "events")
    return e.where("event_type = 'view'").select("user_id").union(e.where("event_type = 'purchase'").select("user_id")).distinct()


@query("SELECT user_id FROM events WHERE ts < TIMESTAMP '2024-01-05' INTERSECT SELECT user_id FROM events WHERE ts >= TIMESTAMP '2024-01-25'")
def setop_intersect(spark, d):
    e = table(spark, d, "events")
    return e.where("ts < timestamp '2024-01-05'").select("user_id").intersect(e.where("ts >= timestamp '2024-01-25'").select("user_id"))


@query("SELECT l_partkey FROM lineitem WHERE l_returnflag = 'A' EXCEPT SELECT l_partkey FROM lineitem WHERE l_returnflag = 'R'")
def setop_except(spark, d):
    rows = table(spark, d, "lineitem")
    return rows.where("l_returnflag = 'A'").select("l_partkey").subtract(rows.where("l_returnflag = 'R'").select("l_partkey"))


@query("SELECT p_partkey, upper(p_brand) AS brand, length(p_name)::INTEGER AS n, replace(p_type, ' ', '_') AS kind, substr(md5(p_name), 1, 6) AS h, p_name LIKE '%a%' AS has_a FROM part")
def fn_string(spark, d):
    return table(spark, d, "part").select("p_partkey", F.upper("p_brand").alias("brand"), F.length("p_name").alias("n"), F.replace("p_type", F.lit(" "), F.lit("_")).alias("kind"), F.substring(F.md5("p_name"), 1, 6).alias("h"), F.col("p_name").like("%a%").alias("has_a"))


@query("SELECT o_orderkey, year(o_orderdate)::INTEGER AS y, month(o_orderdate)::INTEGER AS m, date_trunc('month', o_orderdate)::DATE AS month_start, date_diff('day', DATE '1990-01-01', o_orderdate::DATE)::INTEGER AS days FROM orders")
def fn_date(spark, d):
    return table(spark, d, "orders").select("o_orderkey", F.year("o_orderdate").alias("y"), F.month("o_orderdate").alias("m"), F.to_date(F.date_trunc("month", "o_orderdate")).alias("month_start"), F.datediff(F.to_date("o_orderdate"), F.to_date(F.lit("1990-01-01"))).alias("days"))


@query("SELECT event_id, round(sqrt(abs(value)), 6) AS s, floor(value)::BIGINT AS f, round(ln(1 + abs(value)), 6) AS l, (event_id & 7)::BIGINT AS low, bit_count(event_id)::INTEGER AS ones FROM events")
def fn_math(spark, d):
    return table(spark, d, "events").select("event_id", F.round(F.sqrt(F.abs("value")), 6).alias("s"), F.floor("value").alias("f"), F.round(F.log(1 + F.abs("value")), 6).alias("l"), F.col("event_id").bitwiseAND(F.lit(7).cast("long")).alias("low"), F.bit_count("event_id").alias("ones"))


@query("SELECT vec_id, len(embedding)::INTEGER AS n, list_max(embedding) AS most, list_position(embedding, list_max(embedding))::BIGINT AS at FROM embeddings")
def fn_array(spark, d):
    e = table(spark, d, "embeddings")
    return e.select("vec_id", F.size("embedding").alias("n"), F.array_max("embedding").alias("most"), F.array_position("embedding", F.array_max("embedding")).alias("at"))


@query("SELECT user_id, count(DISTINCT event_type)::BIGINT AS types, (count(*) FILTER (WHERE event_type = 'view'))::BIGINT AS views FROM events GROUP BY user_id")
def fn_map(spark, d):
    counts = table(spark, d, "events").groupBy("user_id", "event_type").agg(F.count("*").alias("n"))
    maps = counts.groupBy("user_id").agg(F.map_from_entries(F.collect_list(F.struct("event_type", "n"))).alias("m"))
    return maps.select("user_id", F.size(F.map_keys("m")).cast("long").alias("types"), F.coalesce(F.col("m")["view"], F.lit(0)).alias("views"))


@query("SELECT event_id, json_extract_string(props, '$.k')::INTEGER AS k FROM events")
def fn_json(spark, d):
    return table(spark, d, "events").select("event_id", F.get_json_object("props", "$.k").cast("int").alias("k"))


_CUTS = "(SELECT quantile_cont(value, [0.125, 0.25, 0.375, 0.5, 0.625, 0.75, 0.875]) AS cuts FROM events)"


@query(f"SELECT event_id, len(list_filter(cuts, lambda c: c < value))::INTEGER AS code FROM events, {_CUTS}")
def quantile_codes(spark, d):
    """Values as one of eight codes, cut at exact quantiles."""
    e = table(spark, d, "events")
    cuts = e.agg(F.percentile("value", F.array(*[F.lit(i / 8) for i in range(1, 8)])).alias("cuts"))
    return e.crossJoin(F.broadcast(cuts)).select("event_id", F.size(F.filter("cuts", lambda c: c < F.col("value"))).alias("code"))


@query("SELECT s_suppkey, s_name, s_nationkey, s_acctbal FROM supplier")
def scan_csv(spark, d):
    """Suppliers written as CSV and read back with their schema."""
    rows, path = table(spark, d, "supplier"), shared_path(spark, "csv")
    rows.write.option("header", "true").option("escape", '"').csv(path)
    return read_text_table(spark, path, rows.schema.simpleString()[7:-1].replace(":", " "))


@query("SELECT n_nationkey, n_name, n_regionkey FROM nation")
def scan_json(spark, d):
    rows, path = table(spark, d, "nation"), shared_path(spark, "json")
    rows.write.json(path)
    return read_text_table(spark, path, rows.schema.simpleString()[7:-1].replace(":", " "), "json")


@query(_SENT_SQL)
def scan_packed(spark, d):
    """Compressed sketches of each device, written as they travel, and one device's read back as counters."""
    spec, path = SketchSpec("cm", 1 << 11), shared_path(spark, "packed")
    sketch = sketches.build(assign_device(streams.five_tuples(spark, d)), spec, ["device"])
    write_clustered(compress.packed(compress.compress(sketch, spec, CompressSpec("ic", 8, 2, iters=2), ["device"])).select("device", "packed"), path, ["device"])
    return read_clustered(spark, path).where("device = 3").agg(F.count("*").alias("counters"), F.sum("val").alias("total"))
