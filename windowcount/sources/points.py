"""Point sets of the experiments, taken from the given tables, each with its SQL counterpart.

D1 orders: distinct x, uniform y.  D2 lineitem, systematic samples of exactly k rows, x = rank.  D3 neighbouring embedding
components (gaussian).  D4 events (skewed).  D5, D6 words of documents (mesh-like, heavy x ties).  D7 gaps between a user's
events.  D8 shifted embedding components (blobs).  D10 line items by day and quantity (extreme ties).
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..operators.reduce import rank_rows

D2_SIZES = (5, 10, 15, 20, 25)  # thousands at the reference scale's tenth; times 10 at sf0.1
DOCS_A_GROUP = 1 << 16  # documents whose words are added up in one window partition
CARDINALITY = {"D5": 52_000, "D6": 200_000, "D7": 62_000}


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def micros(column: str):
    """Microseconds since the epoch; the tables hold timestamps without zone, read as UTC."""
    return F.unix_micros(F.col(column).cast("timestamp"))


def _w(column) -> object:
    return column.cast("decimal(38,2)").alias("w")


def _double(name: str):
    return F.col(name).cast("double")


def systematic(ranked: DataFrame, k: int, n: int) -> DataFrame:
    """Exactly min(k, n) of n rows with `rank` 1..n, evenly spread; rank becomes 1..k."""
    k = min(k, n)
    kept = ranked.where(F.expr(f"(rank * {k}) div {n} <> ((rank - 1) * {k}) div {n}"))
    return kept.withColumn("rank", F.expr(f"(rank * {k}) div {n}"))


def d1(spark: SparkSession, sf_dir: str) -> DataFrame:
    o = table(spark, sf_dir, "orders")
    return o.select(F.col("o_orderkey").alias("pid"), _double("o_orderkey").alias("x"), F.col("o_totalprice").alias("y"), _w(F.col("o_totalprice")))


def d2(spark: SparkSession, sf_dir: str, k: int) -> DataFrame:
    rows = table(spark, sf_dir, "lineitem").select("l_orderkey", "l_extendedprice", "l_quantity")
    ranked, n = rank_rows(rows, ["l_orderkey", "l_extendedprice"])
    s = systematic(ranked, k, n)
    return s.select(F.col("rank").alias("pid"), _double("rank").alias("x"), F.col("l_extendedprice").alias("y"), _w(F.col("l_quantity")))


def d3(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = table(spark, sf_dir, "embeddings").select("vec_id", "embedding", F.explode(F.sequence(F.lit(1), F.lit(50))).alias("k"))
    return e.select((F.col("vec_id") * 100 + F.col("k")).alias("pid"), F.expr("element_at(embedding, k)").cast("double").alias("x"), F.expr("element_at(embedding, k + 1)").cast("double").alias("y"), _w(F.lit(1)))


def d4(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = table(spark, sf_dir, "events")
    return e.select(F.col("event_id").alias("pid"), micros("ts").cast("double").alias("x"), F.col("value").alias("y"), _w(F.col("value")))


def d_words(spark: SparkSession, sf_dir: str, k: int) -> DataFrame:
    """Documents are put in order and not their words: those before a text say where its words lie, and which of them stay."""
    docs = table(spark, sf_dir, "documents").where("text IS NOT NULL").select("doc_id", "n_chars", (F.length("text") - F.length(F.replace("text", F.lit(" "))) + 1).cast("long").alias("words"))
    ranked, _ = rank_rows(docs, ["doc_id"])
    if ranked.groupBy("doc_id").agg(F.count(F.lit(1)).alias("c")).where("c > 1").isEmpty():
        placed, n = _before(ranked)
        k = min(k, n)
        kept = placed.where("(before * {0}) div {1} < ((before + words) * {0}) div {1}".format(k, max(n, 1)))
        each = kept.withColumn("rank", F.explode(F.expr("sequence((before * {0}) div {1} + 1, ((before + words) * {0}) div {1})".format(k, max(n, 1)))))
        s = each.withColumn("ordinal", F.expr(f"(rank * {n} + {k - 1}) div {max(k, 1)} - before - 1"))
    else:  # words of texts with one id alternate
        words = table(spark, sf_dir, "documents").select("doc_id", "n_chars", F.posexplode(F.split("text", " ", -1)).alias("ordinal", "word")).drop("word")
        ranked, n = rank_rows(words, ["doc_id", "ordinal"])
        s = systematic(ranked, k, n)
    return s.select(F.col("rank").alias("pid"), _double("n_chars").alias("x"), (F.col("ordinal") + 1).cast("double").alias("y"), _w(F.lit(1)))


def _before(ranked: DataFrame) -> tuple[DataFrame, int]:
    """(rows with the `words` of all rows of a lower rank as `before`, all words), by groups of DOCS_A_GROUP ranks."""
    grouped = ranked.withColumn("group", F.expr(f"(rank - 1) div {DOCS_A_GROUP}"))
    upto, n = {}, 0
    for r in grouped.groupBy("group").agg(F.sum("words").alias("s")).orderBy("group").collect():  # one number a group
        upto[r["group"]] = n
        n += r["s"]
    earlier = Window.partitionBy("group").orderBy("rank").rowsBetween(Window.unboundedPreceding, -1)
    shift = F.element_at(F.lit([upto[g] for g in range(len(upto))] or [0]), F.col("group").cast("int") + 1)
    return grouped.withColumn("before", (F.coalesce(F.sum("words").over(earlier), F.lit(0)) + shift).cast("long")), n


def d7(spark: SparkSession, sf_dir: str) -> DataFrame:
    w = Window.partitionBy("user_id").orderBy("t", "event_id")
    e = table(spark, sf_dir, "events").select("event_id", "user_id", "value", micros("ts").alias("t"))
    gaps = e.withColumn("gap", (F.col("t") - F.lag("t").over(w)) / F.lit(1e6)).where(F.col("gap").isNotNull())
    ranked, n = rank_rows(gaps, ["event_id"])
    return systematic(ranked, CARDINALITY["D7"], n).select(F.col("event_id").alias("pid"), _double("t").alias("x"), F.col("gap").alias("y"), _w(F.col("value")))


def d8(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = table(spark, sf_dir, "embeddings").select("vec_id", "embedding", "label", F.explode(F.sequence(F.lit(1), F.lit(23))).alias("k"))
    x = F.expr("element_at(embedding, k)").cast("double") + F.col("label")
    y = F.expr("element_at(embedding, k + 1)").cast("double") + (F.col("label") * 7) % 10
    return e.select((F.col("vec_id") * 100 + F.col("k")).alias("pid"), x.alias("x"), y.alias("y"), _w(F.lit(1)))


def d10(spark: SparkSession, sf_dir: str) -> DataFrame:
    line = table(spark, sf_dir, "lineitem")
    return line.select((F.col("l_orderkey") * 10 + F.col("l_linenumber")).alias("pid"), micros("l_shipdate").cast("double").alias("x"), F.col("l_quantity").cast("double").alias("y"), _w(F.col("l_extendedprice")))


# The worked example's points, in order (fixed values).
EXAMPLE = [(1, 5), (1, 8), (1, 13), (1, 25), (1, 27), (1, 39), (5, 43), (5, 48), (5, 52), (10, 72), (10, 78), (10, 83), (15, 55), (15, 40)]


def d9(spark: SparkSession, sf_dir: str = "") -> DataFrame:
    values = ", ".join(f"({i + 1}L, {x}D, {y}D)" for i, (x, y) in enumerate(EXAMPLE))
    return spark.sql(f"SELECT pid, x, y, CAST(1 AS DECIMAL(38,2)) AS w FROM VALUES {values} AS t(pid, x, y)")


def points(spark: SparkSession, sf_dir: str, name: str, k: int | None = None) -> DataFrame:
    """POINT rows of a data set by its name; D2 takes its size k."""
    if name == "D2":
        return d2(spark, sf_dir, k or 15_000)
    if name in ("D5", "D6"):
        return d_words(spark, sf_dir, k or CARDINALITY[name])
    return {"D1": d1, "D3": d3, "D4": d4, "D7": d7, "D8": d8, "D9": d9, "D10": d10, "D11": d1}[name](spark, sf_dir)


def _sampled_sql(source: str, order: str, k: int, columns: str) -> str:
    return f"""(WITH r AS (SELECT *, row_number() OVER (ORDER BY {order}) AS r, count(*) OVER () AS n FROM {source}),
 s AS (SELECT *, least({k}, n) AS k FROM r)
 SELECT CAST((r * k) // n AS BIGINT) AS pid, {columns} FROM s WHERE (r * k) // n <> ((r - 1) * k) // n)"""


def points_sql(name: str, k: int | None = None) -> str:
    """The same rows in DuckDB's SQL, as a subquery."""
    dec = "CAST({} AS DECIMAL(38,2)) AS w"
    if name in ("D1", "D11"):
        return f"(SELECT o_orderkey AS pid, CAST(o_orderkey AS DOUBLE) AS x, o_totalprice AS y, {dec.format('o_totalprice')} FROM orders)"
    if name == "D2":
        return _sampled_sql("lineitem", "l_orderkey, l_extendedprice", k or 15_000, f"CAST((r * k) // n AS DOUBLE) AS x, l_extendedprice AS y, {dec.format('l_quantity')}")
    if name == "D3":
        return f"(SELECT vec_id * 100 + k AS pid, CAST(embedding[k] AS DOUBLE) AS x, CAST(embedding[k + 1] AS DOUBLE) AS y, {dec.format('1')} FROM embeddings, generate_series(1, 50) AS g(k))"
    if name == "D4":
        return f"(SELECT event_id AS pid, CAST(epoch_us(ts) AS DOUBLE) AS x, value AS y, {dec.format('value')} FROM events)"
    if name in ("D5", "D6"):
        source = "(SELECT doc_id, n_chars, unnest(generate_series(1, len(string_split(text, ' ')))) AS ordinal FROM documents)"
        return _sampled_sql(source, "doc_id, ordinal", k or CARDINALITY[name], f"CAST(n_chars AS DOUBLE) AS x, CAST(ordinal AS DOUBLE) AS y, {dec.format('1')}")
    if name == "D7":
        return f"""(SELECT event_id AS pid, CAST(t AS DOUBLE) AS x, gap AS y, {dec.format('value')} FROM
 (SELECT *, least({CARDINALITY['D7']}, n) AS k FROM (SELECT *, row_number() OVER (ORDER BY event_id) AS r, count(*) OVER () AS n FROM (SELECT event_id, value, epoch_us(ts) AS t, (epoch_us(ts) - lag(epoch_us(ts)) OVER (PARTITION BY user_id ORDER BY epoch_us(ts), event_id)) / 1e6 AS gap FROM events) WHERE gap IS NOT NULL))
 WHERE (r * k) // n <> ((r - 1) * k) // n)"""
    if name == "D8":
        return f"(SELECT vec_id * 100 + k AS pid, CAST(embedding[k] AS DOUBLE) + label AS x, CAST(embedding[k + 1] AS DOUBLE) + (label * 7) % 10 AS y, {dec.format('1')} FROM embeddings, generate_series(1, 23) AS g(k))"
    if name == "D10":
        return f"(SELECT l_orderkey * 10 + l_linenumber AS pid, CAST(epoch_us(l_shipdate) AS DOUBLE) AS x, CAST(l_quantity AS DOUBLE) AS y, {dec.format('l_extendedprice')} FROM lineitem)"
    if name == "D9":
        values = ", ".join(f"({i + 1}, {x}, {y})" for i, (x, y) in enumerate(EXAMPLE))
        return f"(SELECT CAST(pid AS BIGINT) AS pid, CAST(x AS DOUBLE) AS x, CAST(y AS DOUBLE) AS y, {dec.format('1')} FROM (VALUES {values}) AS t(pid, x, y))"
    raise KeyError(name)
