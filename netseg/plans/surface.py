"""Queries of the relational surface around the methods, each with its SQL for DuckDB."""

from __future__ import annotations

import tempfile
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions.expressions import log_star, outer_products, packed_trace, soft_threshold
from ..operators import bundles, moments
from ..sources import tables

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLES: dict[str, str] = {}


def query(sql: str | None = None):
    def keep(f):
        QUERIES[f.__name__] = f
        if sql:
            ORACLES[f.__name__] = sql
        return f

    return keep


def _t(spark: SparkSession, d: str, name: str) -> DataFrame:
    return tables.table(spark, d, name)


def day(c: str):
    return F.datediff(F.col(c).cast("date"), F.lit("1992-01-01").cast("date")).cast("long")


DAY = "date_diff('day', DATE '1992-01-01', CAST(l_shipdate AS DATE))"


def line_bundles(spark: SparkSession, d: str) -> DataFrame:
    """Ragged daily bundles of four line-item measures."""
    return bundles.from_table(_t(spark, d, "lineitem"), day("l_shipdate"), ["l_quantity", "l_extendedprice", "l_discount", "l_tax"])


@query("SELECT event_id, user_id, round(value, 6) AS value FROM events WHERE event_type = 'click' AND value > 50")
def scan_events(spark, d):
    return _t(spark, d, "events").where("event_type = 'click' and value > 50").select("event_id", "user_id", F.round("value", 6).alias("value"))


@query(f"SELECT {DAY} // 28 AS seg_id, count(*) AS n, round(sum(l_quantity * l_quantity), 4) AS q_qq, round(sum(l_quantity * l_discount), 4) AS q_qd, round(sum(l_discount * l_discount), 4) AS q_dd FROM lineitem GROUP BY 1")
def segment_moments_daily(spark, d):
    b = bundles.from_table(_t(spark, d, "lineitem"), day("l_shipdate"), ["l_quantity", "l_discount"])
    m = moments.segment_moments(b, 2, every=28)
    return m.select("seg_id", "n", *[F.round(F.col("sxx")[i], 4).alias(c) for i, c in enumerate(["q_qq", "q_qd", "q_dd"])])


@query(f"SELECT {DAY} // 28 AS seg_id, count(*) AS n, round(sum(l_quantity * l_quantity), 4) AS q_qq, round(sum(l_quantity * l_discount), 4) AS q_qd, round(sum(l_discount * l_discount), 4) AS q_dd FROM lineitem GROUP BY 1")
def roundtrip_moments(spark, d):
    b = bundles.from_table(_t(spark, d, "lineitem"), day("l_shipdate"), ["l_quantity", "l_discount"])
    m = moments.segment_moments(b, 2, every=28)
    folder = tempfile.mkdtemp(prefix="netseg-store-") if spark.sparkContext.master.startswith("local[") else spark.conf.get("spark.checkpoint.dir")
    path = f"{folder}/moments-{spark.sparkContext.applicationId}-{abs(hash(d))}"
    tables.save_moments(m, path)
    back = tables.load_moments(spark, path)
    return back.select("seg_id", "n", *[F.round(F.col("sxx")[i], 4).alias(c) for i, c in enumerate(["q_qq", "q_qd", "q_dd"])])


@query("SELECT event_id, round(value * value, 6) AS q0, round(value * (user_id % 7), 6) AS q1, CAST((user_id % 7) * (user_id % 7) AS DOUBLE) AS q2 FROM events")
def outer_products_of_events(spark, d):
    x = _t(spark, d, "events").select("event_id", F.array("value", (F.col("user_id") % 7).cast("double")).alias("x"))
    q = outer_products("x", 2)
    return x.select("event_id", F.round(q[0], 6).alias("q0"), F.round(q[1], 6).alias("q1"), q[2].alias("q2"))


@query("SELECT o_orderkey, round(o_totalprice, 2) AS price FROM orders WHERE o_orderdate >= TIMESTAMP '1996-01-01' AND o_orderdate < TIMESTAMP '1997-01-01' AND o_orderpriority IN ('1-URGENT', '2-HIGH')")
def range_filter(spark, d):
    o = _t(spark, d, "orders")
    return o.where("o_orderdate >= timestamp_ntz'1996-01-01' and o_orderdate < timestamp_ntz'1997-01-01'").where(F.col("o_orderpriority").isin("1-URGENT", "2-HIGH")).select("o_orderkey", F.round("o_totalprice", 2).alias("price"))


@query("SELECT CAST(o_orderdate AS DATE) AS day, c_mktsegment, count(*) AS n, round(sum(o_totalprice), 2) AS price FROM orders JOIN customer ON o_custkey = c_custkey GROUP BY 1, 2")
def orders_by_segment_daily(spark, d):
    o, c = _t(spark, d, "orders"), _t(spark, d, "customer")
    j = o.join(c, o["o_custkey"] == c["c_custkey"])
    return j.groupBy(F.col("o_orderdate").cast("date").alias("day"), "c_mktsegment").agg(F.count(F.lit(1)).alias("n"), F.round(F.sum("o_totalprice"), 2).alias("price"))


@query("SELECT CAST(l_shipdate AS DATE) AS day, r_name, count(*) AS n, round(sum(l_quantity), 2) AS quantity FROM lineitem JOIN supplier ON l_suppkey = s_suppkey JOIN nation ON s_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY 1, 2")
def lineitem_region_daily(spark, d):
    geo = _t(spark, d, "nation").join(F.broadcast(_t(spark, d, "region")), F.col("n_regionkey") == F.col("r_regionkey"))  # 25 rows by the schema
    s = _t(spark, d, "supplier").join(F.broadcast(geo), F.col("s_nationkey") == F.col("n_nationkey")).select("s_suppkey", "r_name")
    j = _t(spark, d, "lineitem").join(s, F.col("l_suppkey") == F.col("s_suppkey"))
    return j.groupBy(F.col("l_shipdate").cast("date").alias("day"), "r_name").agg(F.count(F.lit(1)).alias("n"), F.round(F.sum("l_quantity"), 2).alias("quantity"))


@query("SELECT o_orderkey, count(*) AS lines, round(sum(l_extendedprice), 2) AS price FROM orders JOIN lineitem ON o_orderkey = l_orderkey GROUP BY 1")
def order_line_bundles(spark, d):
    o, l = _t(spark, d, "orders").select("o_orderkey"), _t(spark, d, "lineitem").select("l_orderkey", "l_extendedprice")
    return o.hint("merge").join(l, o["o_orderkey"] == l["l_orderkey"]).groupBy("o_orderkey").agg(F.count(F.lit(1)).alias("lines"), F.round(F.sum("l_extendedprice"), 2).alias("price"))


SPANS = [(0, 100, 0), (100, 250, 1), (250, 400, 2), (400, 700, 1), (700, 1000, 0)]
SPAN_SQL = "(VALUES " + ", ".join(f"({a}, {b}, {c})" for a, b, c in SPANS) + ") s(t_start, t_end, cluster)"


def _spans(spark: SparkSession, rows) -> DataFrame:
    return spark.createDataFrame(rows, "t_start long, t_end long, cluster int")


@query(f"SELECT event_id, cluster FROM events JOIN {SPAN_SQL} ON event_id >= t_start AND event_id < t_end")
def points_to_segments(spark, d):
    """Range join made equi: segments are cut along buckets of 64 ticks."""
    s = _spans(spark, SPANS).withColumn("bucket", F.explode(F.sequence(F.expr("t_start div 64"), F.expr("(t_end - 1) div 64"))))
    e = _t(spark, d, "events").select("event_id", F.expr("event_id div 64").alias("bucket"))
    return e.join(s, "bucket").where("event_id >= t_start and event_id < t_end").select("event_id", "cluster")


@query("SELECT e.event_id, c.cut FROM (SELECT event_id FROM events) e ASOF JOIN (VALUES (0), (100), (250), (400), (700)) c(cut) ON e.event_id >= c.cut")
def asof_cut(spark, d):
    """The last cut at or before each tick.  Cuts are few, so the search runs in an array, not over a sort of all ticks."""
    cuts = F.array(*[F.lit(s[0]) for s in SPANS])
    return _t(spark, d, "events").select("event_id", F.array_max(F.filter(cuts, lambda c: c <= F.col("event_id"))).alias("cut"))


TYPES = ("click", "error", "purchase", "signup", "view")
TICKS_SQL = f"""e AS (SELECT user_id, coalesce(list_position({list(TYPES)}, event_type), 0)::INT - 1 AS found, CASE WHEN value < 25 THEN 0 WHEN value < 50 THEN 1 WHEN value < 75 THEN 2 ELSE 3 END AS truth,
row_number() OVER (PARTITION BY user_id ORDER BY ts, event_id) - 1 AS t, count(*) OVER (PARTITION BY user_id) AS n FROM events)"""
_runs_sql = lambda label, name: f"{name} AS (SELECT user_id, t AS t_start, coalesce(lead(t) OVER (PARTITION BY user_id ORDER BY t), n) AS t_end, {label} AS cluster FROM (SELECT *, {label} IS DISTINCT FROM lag({label}) OVER (PARTITION BY user_id ORDER BY t) AS opens FROM e) WHERE opens)"
RUNS_SQL = f"{TICKS_SQL}, {_runs_sql('found', 'p')}, {_runs_sql('truth', 't')}"


def _runs(spark, d, label: str) -> DataFrame:
    """(user_id, t_start, t_end, cluster): the events of each user in order, cut where their type (found) or band of value (truth) changes."""
    by = Window.partitionBy("user_id")
    kind = F.coalesce(F.array_position(F.array(*map(F.lit, TYPES)), F.col("event_type")), F.lit(0)).cast("int") - 1
    band = F.when(F.col("value") < 25, 0).when(F.col("value") < 50, 1).when(F.col("value") < 75, 2).otherwise(3)
    e = _t(spark, d, "events").select("user_id", (kind if label == "found" else band).alias("cluster"), (F.row_number().over(by.orderBy("ts", "event_id")) - 1).cast("long").alias("t_start"), F.count(F.lit(1)).over(by).alias("n"))
    opens = e.withColumn("opens", ~F.col("cluster").eqNullSafe(F.lag("cluster").over(by.orderBy("t_start")))).where("opens")
    return opens.select("user_id", "t_start", F.coalesce(F.lead("t_start").over(by.orderBy("t_start")), "n").alias("t_end"), "cluster")


@query(f"WITH {RUNS_SQL} SELECT p.cluster AS found, t.cluster AS truth, sum(least(p.t_end, t.t_end) - greatest(p.t_start, t.t_start))::BIGINT AS ticks FROM p JOIN t ON p.user_id = t.user_id AND p.t_start < t.t_end AND t.t_start < p.t_end GROUP BY 1, 2")
def segment_overlap(spark, d):
    """Overlap join of two segmentations of each user, made equi by buckets of 64 ticks."""
    bucketed = lambda label: _runs(spark, d, label).select("user_id", "t_start", "t_end", F.col("cluster").alias(label), F.explode(F.sequence(F.expr("t_start div 64"), F.expr("(t_end - 1) div 64"))).alias("bucket"))
    p = bucketed("found").withColumnsRenamed({"t_start": "a", "t_end": "b"})
    j = p.join(bucketed("truth"), ["user_id", "bucket"])
    low = F.greatest("a", "t_start", F.col("bucket") * 64)
    high = F.least("b", "t_end", (F.col("bucket") + 1) * 64)
    return j.where(low < high).groupBy("found", "truth").agg(F.sum(high - low).alias("ticks"))


@query("SELECT doc_id, lang FROM documents WHERE EXISTS (SELECT 1 FROM labels WHERE labels.doc_id = documents.doc_id)")
def labelled_docs(spark, d):
    return _t(spark, d, "documents").select("doc_id", "lang").join(_t(spark, d, "labels").select("doc_id"), "doc_id", "left_semi")


HOURS = "SELECT unnest(generate_series(TIMESTAMP '2024-01-01', TIMESTAMP '2024-01-30 23:00:00', INTERVAL 1 HOUR)) AS hour"


def _hours(spark: SparkSession) -> DataFrame:
    return spark.sql("SELECT explode(sequence(timestamp_ntz'2024-01-01 00:00:00', timestamp_ntz'2024-01-30 23:00:00', interval 1 hour)) AS hour")


@query(f"SELECT CAST(hour AS VARCHAR) AS hour FROM ({HOURS}) h WHERE NOT EXISTS (SELECT 1 FROM events WHERE date_trunc('hour', ts) = hour)")
def gap_hours(spark, d):
    seen = _t(spark, d, "events").select(F.date_trunc("hour", "ts").cast("timestamp_ntz").alias("hour")).distinct()
    return _hours(spark).join(seen, "hour", "left_anti").select(F.date_format("hour", "yyyy-MM-dd HH:mm:ss").alias("hour"))


@query(f"SELECT CAST(hour AS VARCHAR) AS hour, count(event_id) AS n FROM ({HOURS}) h LEFT JOIN events ON date_trunc('hour', ts) = hour GROUP BY 1")
def dense_calendar(spark, d):
    e = _t(spark, d, "events").groupBy(F.date_trunc("hour", "ts").cast("timestamp_ntz").alias("hour")).agg(F.count(F.lit(1)).alias("n"))
    return _hours(spark).join(e, "hour", "left").select(F.date_format("hour", "yyyy-MM-dd HH:mm:ss").alias("hour"), F.coalesce("n", F.lit(0)).cast("long").alias("n"))


EDGES_FROM = "2024-01-16"
_edge_sql = lambda side, n: f"(SELECT user_id AS var_i, hour(ts)::INT AS var_j, count(*)::DOUBLE AS theta_ij FROM events WHERE user_id IS NOT NULL AND ts {side} TIMESTAMP '{EDGES_FROM}' GROUP BY 1, 2) {n}"


def _edges(spark, d, side: str) -> DataFrame:
    """Edges between users and hours of the day, weighted by their events before (<) or from (>=) a day on."""
    e = _t(spark, d, "events").where(f"user_id is not null and ts {side} timestamp_ntz'{EDGES_FROM}'")
    return e.groupBy(F.col("user_id").alias("var_i"), F.hour("ts").alias("var_j")).agg(F.count(F.lit(1)).cast("double").alias("theta_ij"))


@query(f"SELECT coalesce(a.var_i, b.var_i) AS var_i, coalesce(a.var_j, b.var_j) AS var_j, coalesce(a.theta_ij, 0)::DOUBLE AS before, coalesce(b.theta_ij, 0)::DOUBLE AS after, CASE WHEN a.theta_ij IS NULL THEN 'new' WHEN b.theta_ij IS NULL THEN 'gone' ELSE 'changed' END AS kind FROM {_edge_sql('<', 'a')} FULL JOIN {_edge_sql('>=', 'b')} ON a.var_i = b.var_i AND a.var_j = b.var_j WHERE coalesce(a.theta_ij, 0) <> coalesce(b.theta_ij, 0)")
def edge_diff(spark, d):
    from ..network import difference

    return difference(_edges(spark, d, "<"), _edges(spark, d, ">="))


@query(f"SELECT var_i, var_j FROM {_edge_sql('<', 'a')} INTERSECT SELECT var_i, var_j FROM {_edge_sql('>=', 'b')}")
def edge_intersect(spark, d):
    return _edges(spark, d, "<").select("var_i", "var_j").intersect(_edges(spark, d, ">=").select("var_i", "var_j"))


@query(f"SELECT var_i, var_j FROM {_edge_sql('<', 'a')} EXCEPT SELECT var_i, var_j FROM {_edge_sql('>=', 'b')}")
def edge_except(spark, d):
    return _edges(spark, d, "<").select("var_i", "var_j").exceptAll(_edges(spark, d, ">=").select("var_i", "var_j"))


@query(f"WITH {RUNS_SQL} SELECT user_id, t_start AS cut FROM p UNION SELECT user_id, t_start FROM t")
def cuts_union(spark, d):
    cut = lambda label: _runs(spark, d, label).select("user_id", F.col("t_start").alias("cut"))
    return cut("found").unionByName(cut("truth")).distinct()


@query(f"SELECT cluster, count(*) AS segments, count(DISTINCT event_id % 50) AS residues, min(event_id) AS first_tick FROM events JOIN {SPAN_SQL} ON event_id >= t_start AND event_id < t_end GROUP BY cluster")
def cluster_runs(spark, d):
    return points_to_segments(spark, d).groupBy("cluster").agg(F.count(F.lit(1)).alias("segments"), F.countDistinct(F.col("event_id") % 50).alias("residues"), F.min("event_id").alias("first_tick"))


@query(f"SELECT week, day, count(*) AS n, round(sum(l_quantity * l_discount), 4) AS q FROM (SELECT *, {DAY} AS day, {DAY} // 7 AS week FROM lineitem) GROUP BY ROLLUP (week, day)")
def moments_rollup(spark, d):
    rows = _t(spark, d, "lineitem").select("l_quantity", "l_discount", day("l_shipdate").alias("day")).withColumn("week", F.expr("day div 7"))
    return rows.rollup("week", "day").agg(F.count(F.lit(1)).alias("n"), F.round(F.sum(F.col("l_quantity") * F.col("l_discount")), 4).alias("q"))


@query("SELECT l_returnflag, l_linestatus, count(*) AS n, round(sum(l_quantity * l_tax), 4) AS q FROM lineitem GROUP BY CUBE (l_returnflag, l_linestatus)")
def moments_cube(spark, d):
    return _t(spark, d, "lineitem").cube("l_returnflag", "l_linestatus").agg(F.count(F.lit(1)).alias("n"), F.round(F.sum(F.col("l_quantity") * F.col("l_tax")), 4).alias("q"))


@query("SELECT CAST(date_trunc('hour', ts) AS VARCHAR) AS hour, " + ", ".join(f"round(coalesce(sum(value) FILTER (event_type = '{t}'), 0), 4) AS {t}" for t in TYPES) + " FROM events GROUP BY 1")
def hourly_pivot(spark, d):
    p = _t(spark, d, "events").groupBy(F.date_format(F.date_trunc("hour", "ts"), "yyyy-MM-dd HH:mm:ss").alias("hour")).pivot("event_type", list(TYPES)).agg(F.sum("value"))
    return p.select("hour", *[F.round(F.coalesce(t, F.lit(0.0)), 4).alias(t) for t in TYPES])


@query("SELECT l_orderkey, l_linenumber, dim, round(v, 4) AS v FROM (SELECT l_orderkey, l_linenumber, unnest(['quantity', 'discount', 'tax']) AS dim, unnest([l_quantity, l_discount, l_tax]) AS v FROM lineitem)")
def unpivot_dims(spark, d):
    wide = _t(spark, d, "lineitem").select("l_orderkey", "l_linenumber", F.col("l_quantity").alias("quantity"), F.col("l_discount").alias("discount"), F.col("l_tax").alias("tax"))
    return wide.unpivot(["l_orderkey", "l_linenumber"], ["quantity", "discount", "tax"], "dim", "v").withColumn("v", F.round("v", 4))


@query(f"SELECT {DAY} // 28 AS seg_id, round(corr(l_quantity, l_extendedprice), 6) AS r, round(covar_pop(l_discount, l_tax), 8) AS c, round(stddev_pop(l_quantity), 6) AS s FROM lineitem GROUP BY 1 HAVING count(*) > 3")
def weekly_corr(spark, d):
    g = _t(spark, d, "lineitem").groupBy(F.floor(day("l_shipdate") / 28).cast("long").alias("seg_id"))
    f = g.agg(F.count(F.lit(1)).alias("n"), F.round(F.corr("l_quantity", "l_extendedprice"), 6).alias("r"), F.round(F.covar_pop("l_discount", "l_tax"), 8).alias("c"), F.round(F.stddev_pop("l_quantity"), 6).alias("s"))
    return f.where("n > 3").drop("n")


@query()
def approx_profile(spark, d):
    return _t(spark, d, "events").groupBy("event_type").agg(F.approx_count_distinct("user_id").alias("users"), F.percentile_approx("value", 0.5, 1000).alias("median"))


@query("SELECT event_id, user_id, row_number() OVER w AS k, dense_rank() OVER w AS r, ntile(4) OVER w AS quarter FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)")
def bundle_ordinals(spark, d):
    w = Window.partitionBy("user_id").orderBy("ts", "event_id")
    e = _t(spark, d, "events")
    return e.select("event_id", "user_id", F.row_number().over(w).cast("long").alias("k"), F.dense_rank().over(w).cast("long").alias("r"), F.ntile(4).over(w).cast("long").alias("quarter"))


@query("SELECT event_id, event_type <> lag(event_type) OVER w AS changed, first_value(event_id) OVER w AS first_id, lead(event_id) OVER w AS next_id FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)")
def label_changes(spark, d):
    w = Window.partitionBy("user_id").orderBy("ts", "event_id")
    e = _t(spark, d, "events")
    return e.select("event_id", (F.col("event_type") != F.lag("event_type").over(w)).alias("changed"), F.first("event_id").over(w).alias("first_id"), F.lead("event_id").over(w).alias("next_id"))


@query("SELECT event_id, round(sum(value * value) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS UNBOUNDED PRECEDING), 4) AS q FROM events")
def running_moments(spark, d):
    w = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(Window.unboundedPreceding, 0)
    return _t(spark, d, "events").select("event_id", F.round(F.sum(F.col("value") * F.col("value")).over(w), 4).alias("q"))


@query("SELECT user_id, day, round(sum(v) OVER (PARTITION BY user_id ORDER BY day RANGE BETWEEN 6 PRECEDING AND CURRENT ROW), 4) AS week_value FROM (SELECT user_id, date_diff('day', DATE '2024-01-01', CAST(ts AS DATE)) AS day, sum(value) AS v FROM events GROUP BY 1, 2)")
def rolling_week(spark, d):
    daily = _t(spark, d, "events").groupBy("user_id", F.datediff(F.col("ts").cast("date"), F.lit("2024-01-01").cast("date")).cast("long").alias("day")).agg(F.sum("value").alias("v"))
    w = Window.partitionBy("user_id").orderBy("day").rangeBetween(-6, 0)
    return daily.select("user_id", "day", F.round(F.sum("v").over(w), 4).alias("week_value"))


@query("SELECT day, week, c_mktsegment, round(CASE WHEN s > 1e-12 THEN (price - m) / s ELSE 0 END, 6) AS z FROM (SELECT *, avg(price) OVER p AS m, stddev_pop(price) OVER p AS s FROM (SELECT date_diff('day', DATE '1992-01-01', CAST(o_orderdate AS DATE)) AS day, date_diff('day', DATE '1992-01-01', CAST(o_orderdate AS DATE)) // 7 AS week, c_mktsegment, sum(o_totalprice) AS price FROM orders JOIN customer ON o_custkey = c_custkey GROUP BY ALL) WINDOW p AS (PARTITION BY week, c_mktsegment))")
def weekly_zscore(spark, d):
    o, c = _t(spark, d, "orders"), _t(spark, d, "customer")
    daily = o.join(c, o["o_custkey"] == c["c_custkey"]).groupBy(day("o_orderdate").alias("day"), "c_mktsegment").agg(F.sum("o_totalprice").alias("z")).withColumn("week", F.expr("day div 7"))
    return bundles.normalised(daily, ["z"], ["week", "c_mktsegment"]).withColumn("z", F.round("z", 6)).select("day", "week", "c_mktsegment", "z")


@query("SELECT event_type, arg_max(event_id, value) AS top_event, round(max(value), 6) AS top_value FROM events GROUP BY event_type")
def argmax_cluster(spark, d):
    return _t(spark, d, "events").groupBy("event_type").agg(F.max_by("event_id", "value").alias("top_event"), F.round(F.max("value"), 6).alias("top_value"))


@query("SELECT l_orderkey, l_linenumber, round(l_extendedprice, 2) AS price FROM lineitem ORDER BY l_extendedprice DESC, l_orderkey, l_linenumber LIMIT 20")
def top_edges(spark, d):
    """A top-k report; the limit is the feature."""
    return _t(spark, d, "lineitem").orderBy(F.desc("l_extendedprice"), "l_orderkey", "l_linenumber").limit(20).select("l_orderkey", "l_linenumber", F.round("l_extendedprice", 2).alias("price"))


@query("SELECT conv_id, turn, length(text) AS chars, len(string_split(text, ' ')) AS words, len(regexp_extract_all(text, '[.]')) AS stops FROM conversations")
def conversation_features(spark, d):
    c = _t(spark, d, "conversations")
    return c.select("conv_id", "turn", F.length("text").cast("long").alias("chars"), F.size(F.split("text", " ")).cast("long").alias("words"), F.regexp_count("text", F.lit("[.]")).cast("long").alias("stops"))


@query("SELECT CAST(date_trunc('week', o_orderdate) AS DATE) AS week, count(*) AS n, min(epoch(o_orderdate))::BIGINT AS first_second FROM orders GROUP BY 1")
def calendar_weeks(spark, d):
    o = _t(spark, d, "orders")
    return o.groupBy(F.date_trunc("week", "o_orderdate").cast("date").alias("week")).agg(F.count(F.lit(1)).alias("n"), F.min(F.unix_seconds(F.col("o_orderdate").cast("timestamp"))).alias("first_second"))


LOG_STAR_SQL = """WITH v(n) AS (SELECT event_id FROM events),
a AS (SELECT n, CASE WHEN n > 1 THEN log2(n) ELSE 0 END AS l1 FROM v),
b AS (SELECT *, CASE WHEN l1 > 1 THEN log2(l1) ELSE 0 END AS l2 FROM a),
c AS (SELECT *, CASE WHEN l2 > 1 THEN log2(l2) ELSE 0 END AS l3 FROM b),
e AS (SELECT *, CASE WHEN l3 > 1 THEN log2(l3) ELSE 0 END AS l4 FROM c)
SELECT n, round(log2(2.865064) + l1 + l2 + l3 + l4 + CASE WHEN l4 > 1 THEN log2(l4) ELSE 0 END, 6) AS bits FROM e"""


@query(LOG_STAR_SQL)
def log_star_values(spark, d):
    return _t(spark, d, "events").select(F.col("event_id").alias("n")).select("n", F.round(log_star(F.col("n")), 6).alias("bits"))


@query("SELECT event_id, round(sign(value - 50) * greatest(abs(value - 50) - 10, 0), 6) AS v FROM events")
def soft_thresholded(spark, d):
    return _t(spark, d, "events").select("event_id", F.round(soft_threshold(F.col("value") - 50, F.lit(10.0)), 6).alias("v"))


@query("SELECT l_orderkey, l_linenumber, round(l_quantity * l_tax + 2 * l_discount * 0.5 + l_tax * l_quantity, 6) AS trace FROM lineitem")
def packed_traces(spark, d):
    x = _t(spark, d, "lineitem").select("l_orderkey", "l_linenumber", F.array("l_quantity", "l_discount", "l_tax").alias("a"), F.array("l_tax", F.lit(0.5), "l_quantity").alias("b"))
    return x.select("l_orderkey", "l_linenumber", F.round(packed_trace("a", "b", 2), 6).alias("trace"))


@query(f"SELECT var_i, var_j, theta_ij FROM {_edge_sql('<', 'a')}")
def edge_map(spark, d):
    """Edges to a map of each variable and back."""
    m = _edges(spark, d, "<").groupBy("var_i").agg(F.map_from_entries(F.collect_list(F.struct("var_j", "theta_ij"))).alias("m"))
    return m.select("var_i", F.explode("m").alias("var_j", "theta_ij"))


@query("SELECT event_id, CAST(json_extract_string(props, '$.k') AS BIGINT) AS k FROM events")
def props_k(spark, d):
    return _t(spark, d, "events").select("event_id", F.get_json_object("props", "$.k").cast("long").alias("k"))


@query("SELECT event_id, user_id FROM events WHERE ('0x' || substr(md5(event_id::VARCHAR), 1, 8))::BIGINT % 10 = 3")
def hash_sample(spark, d):
    """A sample for pilot runs, stable under repartitioning."""
    e = _t(spark, d, "events")
    return e.where(F.conv(F.substring(F.md5(F.col("event_id").cast("string")), 1, 8), 16, 10).cast("long") % 10 == 3).select("event_id", "user_id")


@query("SELECT " + DAY + " AS day, count(*) AS n FROM lineitem GROUP BY 1")
def ragged_bundles(spark, d):
    return line_bundles(spark, d).groupBy(F.col("t").alias("day")).agg(F.count(F.lit(1)).alias("n"))
