"""The operator surface around the methods: sources, sinks, joins, aggregations, windows, functions, SQL, streams.

Every entry is (query, SQL) on the given tables; entries without SQL are checked in the tests.
"""

from __future__ import annotations

import uuid

import pandas as pd
import pyarrow as pa

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..operators import reduce
from ..operators.sweep import cut_points
from ..schema import WINDOW
from ..session import by_value, shared_folder, stored
from ..sources.points import micros, points, points_sql
from ..sources.windows import count_sql, uniform_sql, uniform_windows
from ..streaming import jobs

SIDE = 0.2
_W = f"WITH p AS {points_sql('D1')}, q AS {uniform_sql(SIDE)}"
_INSIDE = "p.x BETWEEN q.x0 AND q.x1 AND p.y BETWEEN q.y0 AND q.y1"


def t(spark, sf, name) -> DataFrame:
    return spark.read.parquet(f"{sf}/{name}.parquet")


def pts(spark, sf) -> DataFrame:
    return points(spark, sf, "D1")


def win(spark, sf, n=500) -> DataFrame:
    return uniform_windows(spark, pts(spark, sf), SIDE, n)


def met(spark, sf, how="inner", n=500) -> DataFrame:
    """Windows with the orders inside."""
    return win(spark, sf, n).join(pts(spark, sf), F.expr("x BETWEEN x0 AND x1 AND y BETWEEN y0 AND y1"), how)


def orders_in(spark, sf) -> DataFrame:
    o = t(spark, sf, "orders").select("o_orderkey", "o_custkey", "o_orderstatus", "o_orderpriority")
    return met(spark, sf).join(o, F.col("pid") == F.col("o_orderkey"))


_ORDERS_IN = f"WITH p AS {points_sql('D1')}, q AS {uniform_sql(SIDE)}, m AS (SELECT q.qid, p.y, o.* FROM q JOIN p ON {_INSIDE} JOIN orders o ON p.pid = o.o_orderkey)"
S: dict = {}


def entry(name: str, sql: str | None = None):
    def add(f):
        S[name] = (f, sql)
        return f

    return add


# -- sources and sinks --------------------------------------------------------------------------------------------------
entry("scan_points_parquet", f"SELECT pid, x, y, w FROM {points_sql('D1')}")(pts)


@entry("scan_csv_json_roundtrip", f"WITH p AS {points_sql('D1')} SELECT qid, x0, x1, y0, y1 FROM {uniform_sql(SIDE)}")
def _roundtrip(spark, sf):
    base = f"{shared_folder(spark)}/text-{uuid.uuid4().hex}"
    win(spark, sf).write.option("header", True).csv(f"{base}/csv")
    spark.read.schema(WINDOW).option("header", True).csv(f"{base}/csv").write.json(f"{base}/json")
    return spark.read.schema(WINDOW).json(f"{base}/json")


@entry("source_index")
def _source(spark, sf):
    from ..sources.index_source import PointsSource

    by_value()
    spark.conf.set("spark.sql.python.filterPushdown.enabled", "true")  # a runtime setting
    spark.dataSource.register(PointsSource)
    rows = spark.read.format("windowcount").option("path", f"{sf}/orders.parquet").option("x", "o_orderkey").option("y", "o_totalprice").load()
    return rows.where("x >= 100 AND y >= 1000")


@entry("source_rate_stream")
def _rate(spark, sf):
    stream = spark.readStream.format("rate-micro-batch").option("rowsPerBatch", 100).option("advanceMillisPerBatch", 1000).load()
    return stream_once(stream.select(F.col("value").alias("pid"), F.col("value").cast("double").alias("x"), (F.col("value") % 97).cast("double").alias("y")))


def stream_once(stream: DataFrame) -> DataFrame:
    """One micro-batch of an endless source."""
    spark = stream.sparkSession
    base = f"{shared_folder(spark)}/once-{uuid.uuid4().hex}"

    def keep(batch: DataFrame, number: int) -> None:
        if number == 0:
            batch.write.mode("overwrite").parquet(f"{base}/out")

    query = stream.writeStream.foreachBatch(keep).option("checkpointLocation", f"{base}/state").trigger(once=True).start()
    query.awaitTermination()
    return spark.read.schema(stream.schema).parquet(f"{base}/out")


@entry("sink_partitioned", f"SELECT pid, x, y, CAST(pid % 8 AS INTEGER) AS strip FROM {points_sql('D1')}")
def _sink(spark, sf):
    rows = pts(spark, sf).select("pid", "x", "y", (F.col("pid") % 8).cast("int").alias("strip"))
    return stored(rows.repartition("strip").sortWithinPartitions("strip", "x"), "strips", ("strip",))


# -- projection, filter ---------------------------------------------------------------------------------------------------
entry("proj_points", f"SELECT pid, x, y, w FROM {points_sql('D3')} UNION ALL SELECT pid, x, y, w FROM {points_sql('D4')}")(lambda s, f: points(s, f, "D3").unionByName(points(s, f, "D4")))
entry("filter_window", "SELECT o_orderkey, o_totalprice FROM orders WHERE o_orderkey >= 100 AND o_totalprice BETWEEN 50000 AND 250000")(lambda s, f: t(s, f, "orders").where("o_orderkey >= 100 AND o_totalprice BETWEEN 50000 AND 250000").select("o_orderkey", "o_totalprice"))
entry("filter_strict_left", "SELECT l_orderkey, l_linenumber, l_extendedprice FROM lineitem WHERE l_extendedprice < 20000")(lambda s, f: t(s, f, "lineitem").where("l_extendedprice < 20000").select("l_orderkey", "l_linenumber", "l_extendedprice"))


@entry("filter_in_like_null", "SELECT p_partkey, CASE WHEN p_name LIKE '%e%' THEN 'e' WHEN p_type IS NULL THEN 'none' ELSE 'other' END AS kind FROM part WHERE p_size IN (1, 5, 9, 13, 20) AND p_name IS NOT NULL")
def _in_like(spark, sf):
    kind = F.when(F.col("p_name").like("%e%"), "e").when(F.col("p_type").isNull(), "none").otherwise("other")
    return t(spark, sf, "part").where(F.col("p_size").isin(1, 5, 9, 13, 20) & F.col("p_name").isNotNull()).select("p_partkey", kind.alias("kind"))


# -- joins --------------------------------------------------------------------------------------------------------------
@entry("join_points_customer", "SELECT r_name, count(*) AS cnt, sum(o_totalprice::DECIMAL(38,2)) AS total FROM orders JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY r_name")
def _customer(spark, sf):
    o, c, n, r = (t(spark, sf, x) for x in ("orders", "customer", "nation", "region"))
    # nation and region have 25 and 5 rows at every scale
    rows = o.join(c, F.col("o_custkey") == F.col("c_custkey")).join(F.broadcast(n), F.col("c_nationkey") == F.col("n_nationkey")).join(F.broadcast(r), F.col("n_regionkey") == F.col("r_regionkey"))
    return rows.groupBy("r_name").agg(F.count(F.lit(1)).alias("cnt"), F.sum(F.col("o_totalprice").cast("decimal(18,2)")).cast("decimal(38,2)").alias("total"))


def _line_orders(hint):
    def query(spark, sf):
        line, o = t(spark, sf, "lineitem"), t(spark, sf, "orders").hint(hint)
        return line.join(o, F.col("l_orderkey") == F.col("o_orderkey")).groupBy("o_orderstatus").agg(F.count(F.lit(1)).alias("cnt"))

    return query


_LO = "SELECT o_orderstatus, count(*) AS cnt FROM lineitem JOIN orders ON l_orderkey = o_orderkey GROUP BY o_orderstatus"
entry("join_smj_lineitem_orders", _LO)(_line_orders("merge"))
entry("join_shuffle_hash", _LO)(_line_orders("shuffle_hash"))
entry("join_left_zero_windows", count_sql("D1", uniform_sql(0.02)))(lambda s, f: uniform_windows(s, pts(s, f), 0.02).join(pts(s, f), F.expr("x BETWEEN x0 AND x1 AND y BETWEEN y0 AND y1"), "left").groupBy("qid").agg(F.count("pid").alias("cnt")))


@entry("join_full_outer", "SELECT coalesce(a.k, b.k) AS k, a.n AS orders, b.n AS customers FROM (SELECT o_custkey % 100 AS k, count(*) AS n FROM orders GROUP BY k) a FULL JOIN (SELECT c_custkey % 130 AS k, count(*) AS n FROM customer GROUP BY k) b ON a.k = b.k")
def _full(spark, sf):
    a = t(spark, sf, "orders").groupBy((F.col("o_custkey") % 100).alias("k")).agg(F.count(F.lit(1)).alias("orders"))
    b = t(spark, sf, "customer").groupBy((F.col("c_custkey") % 130).alias("k")).agg(F.count(F.lit(1)).alias("customers"))
    return a.join(b, "k", "full").select("k", "orders", "customers")


_small = lambda s, f: uniform_windows(s, pts(s, f), 0.02)
_SMALL = f"WITH p AS {points_sql('D1')}, q AS {uniform_sql(0.02)}"
entry("join_semi_nonempty", f"{_SMALL} SELECT qid FROM q WHERE EXISTS (SELECT 1 FROM p WHERE {_INSIDE})")(lambda s, f: _small(s, f).join(pts(s, f), F.expr("x BETWEEN x0 AND x1 AND y BETWEEN y0 AND y1"), "left_semi").select("qid"))
entry("join_anti_empty", f"{_SMALL} SELECT qid FROM q WHERE NOT EXISTS (SELECT 1 FROM p WHERE {_INSIDE})")(lambda s, f: _small(s, f).join(pts(s, f), F.expr("x BETWEEN x0 AND x1 AND y BETWEEN y0 AND y1"), "left_anti").select("qid"))
entry("join_range_nl", f"{_W} SELECT qid, pid FROM q JOIN p ON {_INSIDE}")(lambda s, f: met(s, f).select("qid", "pid"))


@entry("join_range_bucketed", f"{_W} SELECT qid, pid FROM q JOIN p ON {_INSIDE}")
def _bucketed(spark, sf):
    """The same join as an equi-join on x buckets with a residual."""
    from ..operators.sweep import slot

    rows = pts(spark, sf)
    cuts = cut_points(rows, "x", 64)
    w = win(spark, sf).withColumn("b", F.explode(F.sequence(slot(cuts, F.col("x0")), slot(cuts, F.col("x1")))))
    return rows.withColumn("b", slot(cuts, F.col("x"))).join(w, "b").where("x BETWEEN x0 AND x1 AND y BETWEEN y0 AND y1").select("qid", "pid")


_LIVES = "(SELECT event_id, user_id, epoch_us(ts) AS s, lead(epoch_us(ts)) OVER (PARTITION BY user_id ORDER BY epoch_us(ts), event_id) AS e FROM events)"


@entry("join_interval_lifespan", f"WITH lives AS {_LIVES}, g AS (SELECT min(s) AS a, max(s) AS b FROM lives) SELECT k, count(*) AS alive FROM (SELECT k, a + ((b - a) * k) // 20 AS moment FROM g, range(1, 20) AS r(k)) m JOIN lives ON s <= moment AND (e IS NULL OR e > moment) GROUP BY k")
def _lifespan(spark, sf):
    """How many users' latest events are alive at 19 moments."""
    e = t(spark, sf, "events").select("event_id", "user_id", micros("ts").alias("s"))
    lives = e.withColumn("e", F.lead("s").over(Window.partitionBy("user_id").orderBy("s", "event_id")))
    span = e.agg(F.min("s").alias("a"), F.max("s").alias("b"))
    at = spark.range(1, 20).withColumnRenamed("id", "k").crossJoin(F.broadcast(span)).select("k", F.expr("a + ((b - a) * k) div 20").alias("at"))  # 19 rows
    return lives.join(F.broadcast(at), F.expr("s <= at AND (e IS NULL OR e > at)")).groupBy("k").agg(F.count(F.lit(1)).alias("alive"))


@entry("join_asof_event", "SELECT p.event_id, c.event_id AS click_id FROM (SELECT event_id, user_id, epoch_us(ts) AS t FROM events WHERE event_type = 'purchase') p ASOF LEFT JOIN (SELECT max(event_id) AS event_id, user_id, epoch_us(ts) AS t FROM events WHERE event_type = 'click' GROUP BY user_id, t) c ON p.user_id = c.user_id AND p.t >= c.t")
def _asof(spark, sf):
    """The last click at or before each purchase of a user: one union and one window, no range join."""
    e = t(spark, sf, "events").where("event_type IN ('click', 'purchase')").select("event_id", "user_id", "event_type", micros("ts").alias("t"))
    order = Window.partitionBy("user_id").orderBy("t", F.when(F.col("event_type") == "click", 0).otherwise(1), "event_id").rowsBetween(Window.unboundedPreceding, 0)
    last = F.last(F.when(F.col("event_type") == "click", F.col("event_id")), ignorenulls=True).over(order)
    return e.withColumn("click_id", last).where("event_type = 'purchase'").select("event_id", "click_id")


entry("join_cross_windows_datasets", f"{_W} SELECT r_name, qid FROM q, region")(lambda s, f: win(s, f).crossJoin(F.broadcast(t(s, f, "region"))).select("r_name", "qid"))


@entry("join_lateral_topk", f"WITH p AS {points_sql('D1')}, q AS {uniform_sql(SIDE)} SELECT qid, n.pid, n.x FROM q, LATERAL (SELECT pid, x FROM p WHERE p.x >= q.x0 ORDER BY x LIMIT 3) n")
def _lateral(spark, sf):
    pts(spark, sf).createOrReplaceTempView("wc_p")
    win(spark, sf).createOrReplaceTempView("wc_q")
    return spark.sql("SELECT qid, n.pid, n.x FROM wc_q, LATERAL (SELECT pid, x FROM wc_p WHERE wc_p.x >= wc_q.x0 ORDER BY x LIMIT 3) n")


# -- aggregation --------------------------------------------------------------------------------------------------------
entry("agg_count_sum_avg", f"{_W} SELECT qid, count(*) AS cnt, sum(w) AS total, sum(w)::DOUBLE / count(*) AS mean FROM q JOIN p ON {_INSIDE} GROUP BY qid")(lambda s, f: met(s, f).groupBy("qid").agg(F.count(F.lit(1)).alias("cnt"), F.sum("w").cast("decimal(38,2)").alias("total")).withColumn("mean", F.col("total").cast("double") / F.col("cnt")))
entry("agg_minmax", f"{_W} SELECT qid, min(y) AS lo, max(y) AS hi FROM q JOIN p ON {_INSIDE} GROUP BY qid")(lambda s, f: met(s, f).groupBy("qid").agg(F.min("y").alias("lo"), F.max("y").alias("hi")))
entry("agg_distinct", f"{_ORDERS_IN} SELECT qid, count(DISTINCT o_custkey) AS customers FROM m GROUP BY qid")(lambda s, f: orders_in(s, f).groupBy("qid").agg(F.countDistinct("o_custkey").alias("customers")))
entry("agg_approx_distinct")(lambda s, f: orders_in(s, f).groupBy("qid").agg(F.approx_count_distinct("o_custkey", 0.02).alias("customers")))
entry("agg_filter_clause", "SELECT count(*) FILTER (l_quantity < 25 AND l_extendedprice < 30000) AS a, count(*) FILTER (l_quantity < 25 AND l_extendedprice >= 30000) AS b, count(*) FILTER (l_quantity >= 25 AND l_extendedprice < 30000) AS c, count(*) FILTER (l_quantity >= 25 AND l_extendedprice >= 30000) AS d FROM lineitem")(lambda s, f: t(s, f, "lineitem").agg(*[F.count_if(F.expr(f"l_quantity {a} 25 AND l_extendedprice {b} 30000")).alias(n) for n, a, b in (("a", "<", "<"), ("b", "<", ">="), ("c", ">=", "<"), ("d", ">=", ">="))]))
_GROUPED = "SELECT qid, o_orderstatus, o_orderpriority, count(*) AS cnt FROM m GROUP BY "
entry("agg_rollup", f"{_ORDERS_IN} {_GROUPED} ROLLUP (qid, o_orderstatus, o_orderpriority)")(lambda s, f: orders_in(s, f).rollup("qid", "o_orderstatus", "o_orderpriority").agg(F.count(F.lit(1)).alias("cnt")))
entry("agg_cube", f"{_ORDERS_IN} {_GROUPED} CUBE (qid, o_orderstatus, o_orderpriority)")(lambda s, f: orders_in(s, f).cube("qid", "o_orderstatus", "o_orderpriority").agg(F.count(F.lit(1)).alias("cnt")))


@entry("agg_grouping_sets", f"{_ORDERS_IN} {_GROUPED} GROUPING SETS ((qid, o_orderstatus), (o_orderpriority), ())")
def _sets(spark, sf):
    orders_in(spark, sf).createOrReplaceTempView("wc_m")
    return spark.sql("SELECT qid, o_orderstatus, o_orderpriority, count(*) AS cnt FROM wc_m GROUP BY GROUPING SETS ((qid, o_orderstatus), (o_orderpriority), ())")


entry("agg_pivot", f"{_ORDERS_IN} SELECT qid, count(*) FILTER (o_orderstatus = 'F') AS \"F\", count(*) FILTER (o_orderstatus = 'O') AS \"O\", count(*) FILTER (o_orderstatus = 'P') AS \"P\" FROM m GROUP BY qid")(lambda s, f: orders_in(s, f).groupBy("qid").pivot("o_orderstatus", ["F", "O", "P"]).agg(F.count(F.lit(1))).fillna(0))
entry("agg_stats", "SELECT l_returnflag, round(stddev_samp(l_quantity), 5) AS sd, round(corr(l_quantity, l_extendedprice), 5) AS r, round(regr_slope(l_extendedprice, l_quantity), 3) AS slope, round(regr_r2(l_extendedprice, l_quantity), 5) AS r2 FROM lineitem GROUP BY l_returnflag")(lambda s, f: t(s, f, "lineitem").groupBy("l_returnflag").agg(F.round(F.stddev_samp("l_quantity"), 5).alias("sd"), F.round(F.corr("l_quantity", "l_extendedprice"), 5).alias("r"), F.round(F.regr_slope("l_extendedprice", "l_quantity"), 3).alias("slope"), F.round(F.regr_r2("l_extendedprice", "l_quantity"), 5).alias("r2")))
entry("agg_percentile", "SELECT event_type, round(quantile_cont(value, 0.5), 6) AS med, round(quantile_cont(value, 0.9), 6) AS p90 FROM events GROUP BY event_type")(lambda s, f: t(s, f, "events").groupBy("event_type").agg(F.round(F.percentile("value", 0.5), 6).alias("med"), F.round(F.percentile("value", 0.9), 6).alias("p90")))
entry("agg_sorted", "SELECT user_id, string_agg(event_type, ',' ORDER BY ts, event_id) AS path FROM events GROUP BY user_id")(lambda s, f: t(s, f, "events").groupBy("user_id").agg(F.array_join(F.transform(F.array_sort(F.collect_list(F.struct("ts", "event_id", "event_type"))), lambda e: e["event_type"]), ",").alias("path")))

# -- window functions -----------------------------------------------------------------------------------------------------
_E = "(SELECT event_id, user_id, event_type, value, epoch_us(ts) AS t FROM events)"
_ev = lambda s, f: t(s, f, "events").select("event_id", "user_id", "event_type", "value", micros("ts").alias("t"))
_ut = lambda: Window.partitionBy("user_id").orderBy("t", "event_id")
entry("win_running_count", f"SELECT event_id, count(*) OVER (PARTITION BY floor(value / 50) ORDER BY t, event_id ROWS UNBOUNDED PRECEDING) AS n FROM {_E}")(lambda s, f: _ev(s, f).select("event_id", F.count(F.lit(1)).over(Window.partitionBy(F.floor(F.col("value") / 50)).orderBy("t", "event_id").rowsBetween(Window.unboundedPreceding, 0)).alias("n")))
entry("win_range_frame", f"SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY t RANGE BETWEEN 86400000000 PRECEDING AND 86400000000 FOLLOWING) AS n FROM {_E}")(lambda s, f: _ev(s, f).select("event_id", F.count(F.lit(1)).over(Window.partitionBy("user_id").orderBy("t").rangeBetween(-86400000000, 86400000000)).alias("n")))
entry("win_rank_family", "SELECT o_orderkey, row_number() OVER w AS rn, rank() OVER v AS rk, dense_rank() OVER v AS dr, round(percent_rank() OVER v, 9) AS pr, ntile(4) OVER w AS nt, round(cume_dist() OVER v, 9) AS cd FROM orders WINDOW w AS (PARTITION BY o_custkey ORDER BY o_totalprice, o_orderkey), v AS (PARTITION BY o_custkey ORDER BY o_orderpriority)")(
    lambda s, f: (lambda w, v: t(s, f, "orders").select("o_orderkey", F.row_number().over(w).alias("rn"), F.rank().over(v).alias("rk"), F.dense_rank().over(v).alias("dr"), F.round(F.percent_rank().over(v), 9).alias("pr"), F.ntile(4).over(w).alias("nt"), F.round(F.cume_dist().over(v), 9).alias("cd")))(Window.partitionBy("o_custkey").orderBy("o_totalprice", "o_orderkey"), Window.partitionBy("o_custkey").orderBy("o_orderpriority"))
)
entry("win_lag_lead", f"SELECT event_id, t - lag(t) OVER w AS gap, lead(event_type) OVER w AS next_type FROM {_E} WINDOW w AS (PARTITION BY user_id ORDER BY t, event_id)")(lambda s, f: _ev(s, f).select("event_id", (F.col("t") - F.lag("t").over(_ut())).alias("gap"), F.lead("event_type").over(_ut()).alias("next_type")))
_ALL = "ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING"
entry("win_first_last_nth", f"SELECT o_orderkey, first_value(o_totalprice) OVER w AS a, last_value(o_totalprice) OVER w AS b, nth_value(o_totalprice, 2) OVER w AS c FROM orders WINDOW w AS (PARTITION BY o_custkey ORDER BY o_orderkey {_ALL})")(lambda s, f: (lambda w: t(s, f, "orders").select("o_orderkey", F.first("o_totalprice").over(w).alias("a"), F.last("o_totalprice").over(w).alias("b"), F.nth_value("o_totalprice", 2).over(w).alias("c")))(Window.partitionBy("o_custkey").orderBy("o_orderkey").rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)))
entry("win_moving_avg", f"SELECT event_id, round(avg(value) OVER (PARTITION BY user_id ORDER BY t, event_id ROWS BETWEEN 3 PRECEDING AND 3 FOLLOWING), 6) AS m FROM {_E}")(lambda s, f: _ev(s, f).select("event_id", F.round(F.avg("value").over(_ut().rowsBetween(-3, 3)), 6).alias("m")))

# -- sorting, limits, sets ------------------------------------------------------------------------------------------------
entry("sort_global", f"SELECT pid, x, y FROM {points_sql('D1')}")(lambda s, f: pts(s, f).select("pid", "x", "y").orderBy("y", "x"))
entry("topk_windows", f"{_W} SELECT qid, count(*) AS cnt FROM q JOIN p ON {_INSIDE} GROUP BY qid ORDER BY cnt DESC, qid LIMIT 10")(lambda s, f: met(s, f).groupBy("qid").agg(F.count(F.lit(1)).alias("cnt")).orderBy(F.desc("cnt"), "qid").limit(10))
entry("limit_offset", "SELECT o_orderkey FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 20 OFFSET 30")(lambda s, f: t(s, f, "orders").orderBy(F.desc("o_totalprice"), "o_orderkey").offset(30).limit(20).select("o_orderkey"))
_LEFT, _RIGHT = "SELECT o_custkey FROM orders WHERE o_totalprice <= 300000", "SELECT o_custkey FROM orders WHERE o_totalprice >= 200000"
_sets2 = lambda s, f: (t(s, f, "orders").where("o_totalprice <= 300000").select("o_custkey"), t(s, f, "orders").where("o_totalprice >= 200000").select("o_custkey"))
for _name, _op, _word in (("set_union", lambda a, b: a.union(b).distinct(), "UNION"), ("set_union_all", lambda a, b: a.unionAll(b), "UNION ALL"), ("set_intersect", lambda a, b: a.intersect(b), "INTERSECT"), ("set_except", lambda a, b: a.subtract(b), "EXCEPT"), ("set_except_all", lambda a, b: a.exceptAll(b), "EXCEPT ALL")):
    entry(_name, f"{_LEFT} {_word} {_RIGHT}")(lambda s, f, op=_op: op(*_sets2(s, f)))

# -- scalar functions -----------------------------------------------------------------------------------------------------
entry("fn_string", "SELECT doc_id, upper(substr(source, 1, 3)) AS head, concat(lang, '-', source) AS tag, length(trim(text)) AS n, len(string_split(text, ' ')) AS words, regexp_matches(text, '[0-9]') AS digits, replace(source, 'src', 's') AS s FROM documents")(
    lambda s, f: t(s, f, "documents").select("doc_id", F.upper(F.substring("source", 1, 3)).alias("head"), F.concat("lang", F.lit("-"), "source").alias("tag"), F.length(F.trim("text")).cast("long").alias("n"), F.size(F.split("text", " ", -1)).cast("long").alias("words"), F.col("text").rlike("[0-9]").alias("digits"), F.replace("source", F.lit("src"), F.lit("s")).alias("s"))
)
entry("fn_date", "SELECT o_orderkey, year(o_orderdate) AS y, month(o_orderdate) AS m, epoch_us(date_trunc('month', o_orderdate)) AS mon, date_diff('day', DATE '1992-01-01', o_orderdate::DATE) AS d FROM orders")(lambda s, f: t(s, f, "orders").select("o_orderkey", F.year("o_orderdate").cast("long").alias("y"), F.month("o_orderdate").cast("long").alias("m"), F.unix_micros(F.date_trunc("month", F.col("o_orderdate").cast("timestamp"))).alias("mon"), F.datediff(F.col("o_orderdate").cast("date"), F.lit("1992-01-01").cast("date")).cast("long").alias("d")))
entry("fn_math", "SELECT l_orderkey, l_linenumber, round(ln(l_extendedprice), 6) AS a, ceil(l_extendedprice / 7) AS b, floor(l_quantity / 3) AS c, round(pow(l_quantity, 1.5), 4) AS d, round(sqrt(l_extendedprice), 6) AS e, greatest(l_quantity, 25) AS g, least(l_quantity, 25) AS h, l_orderkey % 7 AS k FROM lineitem")(
    lambda s, f: t(s, f, "lineitem").select("l_orderkey", "l_linenumber", F.round(F.log("l_extendedprice"), 6).alias("a"), F.ceil(F.col("l_extendedprice") / 7).cast("double").alias("b"), F.floor(F.col("l_quantity") / 3).cast("double").alias("c"), F.round(F.pow("l_quantity", F.lit(1.5)), 4).alias("d"), F.round(F.sqrt("l_extendedprice"), 6).alias("e"), F.greatest("l_quantity", F.lit(25.0)).alias("g"), F.least("l_quantity", F.lit(25.0)).alias("h"), (F.col("l_orderkey") % 7).alias("k"))
)
entry("fn_array", "SELECT vec_id, len(embedding) AS n, round(list_sum(list_transform(embedding, lambda v: v::DOUBLE * v::DOUBLE)), 5) AS sq, len(list_filter(embedding, lambda v: v > 0)) AS pos, list_sort(embedding)[1] AS lo, embedding[3:5] AS part FROM embeddings")(
    lambda s, f: t(s, f, "embeddings").select("vec_id", F.size("embedding").cast("long").alias("n"), F.round(F.aggregate("embedding", F.lit(0.0), lambda a, v: a + v.cast("double") * v.cast("double")), 5).alias("sq"), F.size(F.filter("embedding", lambda v: v > 0)).cast("long").alias("pos"), F.array_sort("embedding")[0].alias("lo"), F.slice("embedding", 3, 3).alias("part"))
)
entry("fn_json_map", "SELECT event_id, CAST(json_extract_string(props, '$.k') AS VARCHAR) AS k, json_extract_string(props, '$.none') AS missing FROM events")(lambda s, f: t(s, f, "events").select("event_id", F.get_json_object("props", "$.k").alias("k"), F.map_from_entries(F.array(F.struct(F.lit("a"), F.get_json_object("props", "$.none"))))["a"].alias("missing")))

# -- subqueries, CTE, nulls, sampling ---------------------------------------------------------------------------------------


def _sql(text: str, *tables: str):
    """A query whose text runs in both engines."""

    def query(spark, sf):
        for name in tables:
            t(spark, sf, name).createOrReplaceTempView(name)
        return spark.sql(text)

    return query


for _name, _text, _tables in (
    ("sub_scalar", "SELECT o_orderkey FROM orders WHERE o_totalprice > (SELECT avg(o_totalprice) * 1.5 FROM orders)", ("orders",)),
    ("sub_exists", "SELECT c_custkey FROM customer c WHERE EXISTS (SELECT 1 FROM orders o WHERE o.o_custkey = c.c_custkey AND o.o_totalprice > 300000)", ("orders", "customer")),
    ("sub_in", "SELECT doc_id, lang FROM documents WHERE doc_id IN (SELECT doc_id FROM labels WHERE quality = 1)", ("documents", "labels")),
    ("cte_nonrec", "WITH a AS (SELECT o_custkey, count(*) AS n FROM orders GROUP BY o_custkey), b AS (SELECT n, count(*) AS customers FROM a GROUP BY n) SELECT n, customers FROM b", ("orders",)),
):
    entry(_name, _text)(_sql(_text, *_tables))


@entry("sub_correlated_count", f"{_W} SELECT qid, (SELECT count(*) FROM p WHERE {_INSIDE}) AS cnt FROM q")
def _correlated(spark, sf):
    """The definition as a correlated subquery."""
    pts(spark, sf).createOrReplaceTempView("wc_p")
    win(spark, sf).createOrReplaceTempView("wc_q")
    return spark.sql("SELECT qid, (SELECT count(*) FROM wc_p p WHERE p.x BETWEEN q.x0 AND q.x1 AND p.y BETWEEN q.y0 AND q.y1) AS cnt FROM wc_q q")


@entry("cte_recursive", "WITH RECURSIVE g(i, points) AS (SELECT 1, 255.0::DOUBLE UNION ALL SELECT i + 1, points * 70.7010 FROM g WHERE i < 6) SELECT i, round(points, 2) AS points FROM g")
def _recursive(spark, sf):
    """Level-up points by recursion."""
    return spark.sql("WITH RECURSIVE g(i, points) AS (SELECT 1, 255.0D UNION ALL SELECT i + 1, points * 70.7010D FROM g WHERE i < 6) SELECT i, round(points, 2) AS points FROM g")


@entry("null_points", f"SELECT count(*) AS kept FROM {points_sql('D4')}")
def _nulls(spark, sf):
    """Points without a coordinate are no points."""
    from ..operators.sweep import sweep_count

    gone = spark.createDataFrame([(-1, None, 1.0, None), (-2, 1.0, None, None), (-3, None, None, None)], "pid long, x double, y double, w decimal(38,2)")
    everything = spark.createDataFrame([(0, float("-inf"), float("inf"), float("-inf"), float("inf"))], WINDOW)
    return sweep_count(points(spark, sf, "D4").unionByName(gone), everything).select(F.col("cnt").alias("kept"))


entry("sample_mod", "SELECT l_orderkey, l_linenumber, l_extendedprice FROM lineitem WHERE l_orderkey % 10 = 3")(lambda s, f: t(s, f, "lineitem").where("l_orderkey % 10 = 3").select("l_orderkey", "l_linenumber", "l_extendedprice"))
entry("sample_systematic", f"SELECT pid, x, y FROM {points_sql('D2', 700)}")(lambda s, f: points(s, f, "D2", 700).select("pid", "x", "y"))

# -- streams --------------------------------------------------------------------------------------------------------------
_start = lambda df: df.withColumn("start", F.unix_micros("start"))
entry("st_tumbling", "SELECT epoch_us(time_bucket(INTERVAL 1 HOUR, ts)) AS start, event_type, count(*) AS cnt FROM events GROUP BY ALL")(lambda s, f: _start(jobs.drained(jobs.tumbling(jobs.events_stream(s, f)), "complete")))
entry("st_sliding", "SELECT epoch_us(start) AS start, count(*) AS cnt FROM (SELECT unnest([time_bucket(INTERVAL 15 MINUTE, ts) - k * INTERVAL 15 MINUTE for k in [0, 1, 2, 3]]) AS start FROM events) GROUP BY ALL")(lambda s, f: _start(jobs.drained(jobs.sliding(jobs.events_stream(s, f)), "complete")))
entry("st_session", "SELECT user_id, min(t) AS start, count(*) AS cnt FROM (SELECT *, sum(new) OVER (PARTITION BY user_id ORDER BY t, event_id) AS s FROM (SELECT event_id, user_id, epoch_us(ts) AS t, CASE WHEN epoch_us(ts) - lag(epoch_us(ts)) OVER (PARTITION BY user_id ORDER BY epoch_us(ts), event_id) < 1800000000 THEN 0 ELSE 1 END AS new FROM events)) GROUP BY user_id, s")(lambda s, f: _start(jobs.drained(jobs.sessions(jobs.events_stream(s, f)), "complete")))
entry("st_dedup", "SELECT event_id, user_id FROM events")(lambda s, f: jobs.drained((lambda e: e.union(e))(jobs.events_stream(s, f, ("event_id", "user_id", "ts"))).withWatermark("ts", "1 day").dropDuplicatesWithinWatermark(["event_id"]).select("event_id", "user_id")))
entry("st_watermark_late")(lambda s, f: jobs.drained(_start(jobs.tumbling(jobs.events_stream(s, f).withWatermark("ts", "1 hour")))))
entry("st_stream_static_join", f"WITH p AS {points_sql('D4')}, q AS {uniform_sql(SIDE)} SELECT qid, count(*) AS cnt FROM q JOIN p ON {_INSIDE} GROUP BY qid")(lambda s, f: jobs.drained(jobs.running_window_counts(jobs.events_stream(s, f), uniform_windows(s, points(s, f, "D4"), SIDE)), "complete"))
entry("st_stream_stream_interval", "SELECT a.event_id AS click_id, b.event_id AS purchase_id FROM events a JOIN events b ON a.user_id = b.user_id AND a.event_type = 'click' AND b.event_type = 'purchase' AND a.ts <= b.ts AND a.ts >= b.ts - INTERVAL 10 MINUTE")(lambda s, f: jobs.drained(jobs.click_then_purchase(jobs.events_stream(s, f))))
entry("st_stateful_index", "SELECT strip, n // 100 AS full_pages, n % 100 AS in_page FROM (SELECT CASE WHEN value >= 100 THEN 2 WHEN value >= 30 THEN 1 ELSE 0 END AS strip, count(*) AS n FROM events GROUP BY strip)")(lambda s, f: jobs.drained(jobs.strip_states(jobs.events_stream(s, f), [30.0, 100.0])))


@entry("sink_foreach_batch", f"SELECT count(*) AS n, min(x) AS a, max(x) AS b FROM {points_sql('D4')}")
def _foreach(spark, sf):
    """Pages appended batch by batch, then read back."""
    stream = jobs.events_stream(spark, sf).select("event_id", F.unix_micros("ts").cast("double").alias("x"), "value")
    return jobs.drained(stream, "append").agg(F.count(F.lit(1)).alias("n"), F.min("x").alias("a"), F.max("x").alias("b"))


# -- user functions ---------------------------------------------------------------------------------------------------------
def _udf(kind):
    def query(spark, sf):
        by_value()
        rows = pts(spark, sf)
        if kind == "scalar":
            inside = F.udf(lambda x, y: bool(x is not None and y is not None and x >= 100 and y <= 200000), "boolean")
        elif kind == "pandas":
            from pyspark.sql.functions import pandas_udf

            @pandas_udf("boolean")
            def inside(x: pd.Series, y: pd.Series) -> pd.Series:
                return (x >= 100) & (y <= 200000)
        else:
            from pyspark.sql.functions import arrow_udf

            @arrow_udf("boolean")
            def inside(x: pa.Array, y: pa.Array) -> pa.Array:
                import pyarrow.compute as pc

                return pc.and_(pc.greater_equal(x, 100.0), pc.less_equal(y, 200000.0))

        return rows.where(inside("x", "y")).select("pid")

    return query


_UDF = f"SELECT pid FROM {points_sql('D1')} WHERE x >= 100 AND y <= 200000"
for _kind in ("scalar", "pandas", "arrow"):
    entry(f"udf_{_kind}", _UDF)(_udf(_kind))


@entry("udaf_grouped", "SELECT CAST(o_orderkey % 16 AS BIGINT) AS strip, round(avg(o_totalprice), 4) AS mean FROM orders GROUP BY strip")
def _udaf(spark, sf):
    from pyspark.sql.functions import pandas_udf

    by_value()

    @pandas_udf("double")
    def mean(v: pd.Series) -> float:
        return float(v.mean())

    return pts(spark, sf).groupBy((F.col("pid") % 16).alias("strip")).agg(F.round(mean("y"), 4).alias("mean"))


@entry("udtf_probes", f"{_W} SELECT qid, 1::INTEGER AS sign, x1 AS t FROM q UNION ALL SELECT qid, -1::INTEGER, x0 FROM q")
def _udtf(spark, sf):
    by_value()

    class Probes:
        def eval(self, qid: int, x0: float, x1: float):
            yield qid, 1, x1
            yield qid, -1, x0

    spark.udtf.register("wc_probes", F.udtf(Probes, returnType="qid long, sign int, t double"))
    win(spark, sf).createOrReplaceTempView("wc_q")
    return spark.sql("SELECT r.qid, r.sign, r.t FROM wc_q q, LATERAL wc_probes(q.qid, q.x0, q.x1) r")


@entry("udf_group_map", "SELECT CAST(o_orderkey % 4 AS BIGINT) AS strip, count(*) AS n FROM orders GROUP BY strip")
def _group_map(spark, sf):
    by_value()

    def size(key, frame: pd.DataFrame) -> pd.DataFrame:
        return pd.DataFrame({"strip": [key[0]], "n": [len(frame)]})

    return pts(spark, sf).select((F.col("pid") % 4).alias("strip"), "x").groupBy("strip").applyInPandas(size, "strip long, n long")


@entry("sql_window_count", count_sql("D1", uniform_sql(SIDE)))
def _facade(spark, sf):
    """Plain SQL over views, through the two-probe reduction."""
    pts(spark, sf).createOrReplaceTempView("wc_points")
    reduce.to_probes(win(spark, sf)).createOrReplaceTempView("wc_probe_rows")
    return spark.sql("SELECT r.qid, CAST(sum(CASE WHEN p.pid IS NULL THEN 0 ELSE r.sign END) AS BIGINT) AS cnt FROM wc_probe_rows r LEFT JOIN wc_points p ON p.y BETWEEN r.y0 AND r.y1 AND (p.x < r.t OR (NOT r.strict AND p.x = r.t)) GROUP BY r.qid")


QUERIES = {name: q for name, (q, _) in S.items()}
ORACLE_SQL = {name: sql for name, (_, sql) in S.items() if sql}
