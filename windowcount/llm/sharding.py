"""Sharding by extendible hashing, in DataFrame functions only.

The key's hash has 60 bits (the first 15 hex digits of its MD5).  A directory entry is a prefix of these bits.  A bucket splits
on its next bit while its bytes exceed the limit, so a row's shard is its shortest prefix whose rows fit.  Rows are summed by
fine cells once; sums go up the directory `STEP` bits at a time, each step a group of at most 2**STEP children, so no key gathers
all cells.  A prefix is a shard where it fits and the prefix above it does not: only oversized buckets split.  Cells still too
large are refined by deeper bits; only their rows take part.  Cells that hold a share of all rows (a hot key) are few, and are
looked up by broadcast, so that their rows stay where they are.

Rows that share the whole key cannot be told apart by its bits: a bucket still too large at `DEEPEST` bits keeps them together
and is marked `overflow`.  A single row above the limit gets a shard of its own once its bits differ from its neighbours'.

Defined results: null key hashes like the empty text; null text has no bytes.  Empty table: empty result, no shards.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ._common import documents, written

LIMIT = 1 << 20  # bytes of text in a shard
DEEPEST = 60
DEEPER = 16  # bits added where cells are still too large
STEP = 4  # bits that sums go up at once
HOT_SHARE = 1000  # cells of more than 1/1000 of the rows are at most 1000


def _bits(key):
    return F.conv(F.substring(F.md5(F.coalesce(key.cast("string"), F.lit(""))), 1, 15), 16, 10).cast("long")


def _step(level: DataFrame, at: int, bits: int, limit: int, deepest: bool) -> DataFrame:
    """(prefix, n_bytes, n_docs) of `at` bits summed to `at - bits`, with `shards`: the prefixes in between that are shards."""
    children = range(1 << bits)
    low = F.col("prefix").bitwiseAND(F.lit((1 << bits) - 1))
    sums = [F.sum(F.when(low == i, F.col(c)).otherwise(0)).alias(f"{c}{i}") for i in children for c in ("n_bytes", "n_docs")]
    wide = level.groupBy(F.shiftright("prefix", bits).alias("up")).agg(*sums)

    def total(column: str, depth: int, i: int):
        """Sum of the i-th prefix `depth` bits below the group's."""
        size = 1 << (bits - depth)
        out = F.col(f"{column}{i * size}")
        for j in range(i * size + 1, (i + 1) * size):
            out = out + F.col(f"{column}{j}")
        return out

    nodes = []
    for depth in range(1, bits + 1):
        for i in range(1 << depth):
            n_bytes, n_docs = total("n_bytes", depth, i), total("n_docs", depth, i)
            fits = n_bytes <= limit
            here = F.struct(F.lit(at - bits + depth).alias("depth"), (F.shiftleft("up", depth) + i).alias("prefix"), n_bytes.alias("shard_bytes"), n_docs.alias("shard_docs"), fits.alias("fits"))
            last = F.lit(deepest and depth == bits)  # nothing is known below: too large a cell goes on to the next round
            nodes.append(F.when((n_docs > 0) & (total("n_bytes", depth - 1, i >> 1) > limit) & (fits | last), here))
    shards = F.filter(F.array(*nodes), lambda s: s.isNotNull())
    return wide.select(F.col("up").alias("prefix"), total("n_bytes", 0, 0).alias("n_bytes"), total("n_docs", 0, 0).alias("n_docs"), shards.alias("shards"))


def _directory(cells: DataFrame, top: int, depth: int, limit: int) -> DataFrame:
    """(depth, prefix, shard_bytes, shard_docs, fits): the shards below `top` bits, from cells (prefix, n_bytes, n_docs) of `depth` bits.

    Prefixes of `top` bits are known to be too large, but for the whole (no bits), which may be one shard.
    """
    level, at, found = cells, depth, None
    while at > top:
        bits = min(STEP, at - top)
        level = written(_step(level, at, bits, limit, at == depth), "directory")
        part = level.select(F.explode("shards").alias("s")).select("s.*")
        found = part if found is None else found.unionByName(part)
        at -= bits
    if top == 0:
        whole = level.where(F.col("n_bytes") <= limit).select(F.lit(0).alias("depth"), "prefix", F.col("n_bytes").alias("shard_bytes"), F.col("n_docs").alias("shard_docs"), F.lit(True).alias("fits"))
        found = found.unionByName(whole)
    return found


def shard(docs: DataFrame, key: str = "doc_id", limit: int = LIMIT) -> DataFrame:
    """(doc_id, shard, depth, n_bytes, shard_bytes, shard_docs, overflow); shard is the prefix in binary digits ('' = one shard)."""
    rows = docs.select(F.col(key).alias("doc_id"), _bits(F.col(key)).alias("bits"), F.coalesce(F.octet_length("text"), F.lit(0)).cast("long").alias("n_bytes"))
    rows = written(rows, "sizes")
    total = rows.agg(F.sum("n_bytes").alias("b"), F.count(F.lit(1)).alias("n")).first()
    depth, top = min(DEEPEST, 3 + max(0, ((total["b"] or 0) // limit).bit_length())), 0
    done = None
    while True:
        cell = F.shiftright("bits", DEEPEST - depth)
        cells = written(rows.groupBy(cell.alias("prefix")).agg(F.sum("n_bytes").alias("n_bytes"), F.count(F.lit(1)).alias("n_docs")), "cells")
        directory = written(_directory(cells, top, depth, limit), "shards")
        depths = sorted(r["depth"] for r in directory.select("depth").distinct().collect())  # at most DEEPEST numbers
        ways = F.array(*[F.struct(F.lit(d).alias("depth"), F.shiftright("cell", depth - d).alias("prefix")) for d in depths or [depth]])
        entries = cells.select(F.col("prefix").alias("cell"), "n_docs").select("cell", "n_docs", F.explode(ways).alias("w")).select("cell", "n_docs", "w.*").join(directory, ["depth", "prefix"]).drop("prefix")
        named = rows.withColumn("cell", cell)
        hot = F.broadcast(entries.where(F.col("n_docs") > total["n"] / HOT_SHARE).drop("n_docs"))  # at most HOT_SHARE rows
        placed = named.join(hot, "cell").unionByName(named.join(hot.select("cell"), "cell", "left_anti").join(entries.drop("n_docs"), "cell"))
        part = placed.where(F.col("fits") | F.lit(depth == DEEPEST))
        done = part if done is None else done.unionByName(part)
        if depth == DEEPEST or directory.where("NOT fits").isEmpty():
            break
        rows = written(placed.where("NOT fits").select("doc_id", "bits", "n_bytes"), "rest")
        top, depth = depth, min(DEEPEST, depth + DEEPER)
    digits = F.lpad(F.bin("bits"), DEEPEST, "0")
    return done.select("doc_id", F.substring(digits, F.lit(1), F.col("depth")).alias("shard"), F.col("depth").cast("int"), "n_bytes", "shard_bytes", "shard_docs", (~F.col("fits")).alias("overflow"))


def write_shards(docs: DataFrame, path: str, key: str = "doc_id", limit: int = LIMIT) -> None:
    """Write docs as Parquet, one folder a shard."""
    bits = shard(docs, key, limit).select(F.col("doc_id").alias("__wc_key"), F.concat(F.lit("s"), "shard").alias("__wc_shard")).distinct()
    docs.join(bits, F.col(key).eqNullSafe(F.col("__wc_key"))).drop("__wc_key").repartition("__wc_shard").write.partitionBy("__wc_shard").parquet(path)


def op9_sharding(spark: SparkSession, sf_dir: str) -> DataFrame:
    return shard(documents(spark, sf_dir))


# All 60 prefixes of every document: fine for the small tables of the check against SQL.
_SQL = f"""
WITH k AS (SELECT doc_id, ('0x' || substr(md5(coalesce(CAST(doc_id AS VARCHAR), '')), 1, 15))::BIGINT AS bits, coalesce(strlen(text), 0) AS n_bytes FROM documents),
d AS (SELECT unnest(generate_series(0, {DEEPEST})) AS depth),
s AS (SELECT depth, bits >> ({DEEPEST} - depth) AS prefix, CAST(sum(n_bytes) AS BIGINT) AS shard_bytes, count(*) AS shard_docs FROM k, d GROUP BY ALL),
f AS (SELECT k.doc_id, k.bits, k.n_bytes, s.depth, s.shard_bytes, s.shard_docs, row_number() OVER (PARTITION BY k.doc_id ORDER BY s.shard_bytes > {LIMIT}, CASE WHEN s.shard_bytes <= {LIMIT} THEN s.depth ELSE -s.depth END) AS r
      FROM k JOIN s ON (k.bits >> ({DEEPEST} - s.depth)) = s.prefix)
SELECT doc_id, substr(lpad(bin(bits), {DEEPEST}, '0'), 1, depth) AS shard, CAST(depth AS INTEGER) AS depth, n_bytes, shard_bytes, shard_docs, shard_bytes > {LIMIT} AS overflow FROM f WHERE r = 1
"""

QUERIES = {"op9_sharding": op9_sharding}
ORACLE_SQL = {"op9_sharding": _SQL}
