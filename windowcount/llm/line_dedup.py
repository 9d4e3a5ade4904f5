"""Removal of repeated runs of lines, by a suffix order over line-ID sequences.

Each document is the sequence of its lines that have a word; equal lines have equal ids (128-bit hashes of the line without
blanks at its ends), and the order of the ids is the alphabet's.  Suffixes are ordered by distributed prefix doubling: the
rank of the 2**t lines from a position on is their place in the order of all such stretches; one round joins rank(p) with
rank(p + 2**t), sorts the distinct pairs by range partitions and numbers them, which keeps the order.  The suffixes with a
common prefix of m lines, an interval of the longest-common-prefix array, lie next to each other in that order, and are named
by the ranks of the prefix's first and last 2**t lines, t = floor(log2 m), which overlap.  The first position of an interval is
the copy that stays.  The only prefixes that matter are the shortest of at least `min_words` words: a line belongs to a
maximal repeated run of that many words if and only if the shortest such stretch forward from some line, or backward from
some line, covers it and occurs earlier.  A stretch has at most `min_words` lines, so six rounds settle 50 words at any
size of input; ranks of longer stretches would order suffixes further, but remove no other line.

A line or stretch that has a share of all positions is one of at most `HOT_SHARE`, and is looked up by broadcast: its positions
stay where they are.  Only lines that occur twice or more enter the rounds.  Later copies are deleted, the first copy stays.

Defined results.  Null or empty text: no lines, nothing deleted, text stays as it is.  Rows that repeat both doc_id and
text (null ids too): one row is the first, all others are copies of it and lose all lines if these have `min_words` words.
Equal doc_id with other text: documents of their own.  Null doc_id sorts first.  Whole-number ids sort by value, ids of any
other type by a hash of their text.  A line without a word goes with the line with a word before it.  Line order, and so
"first", is by (doc_id, hash of text, line).
"""

from __future__ import annotations

from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ._common import documents, drop_kept, extended, ship, written

MIN_WORDS = 50
HOT_SHARE = 1000
_POS = ("d", "h", "p")


def _stretches(words: list[int], least: int) -> tuple:
    """For each line, how many lines from it on (and back from it) have `least` words; 0 if too few remain."""
    import numpy as np

    total = np.concatenate([[0], np.cumsum(words)])
    n = len(words)
    to = np.searchsorted(total, total[:-1] + least, side="left")
    forward = np.where(to <= n, to - np.arange(n), 0)
    back = np.searchsorted(total, total[1:] - least, side="right") - 1
    backward = np.where(total[1:] >= least, np.arange(1, n + 1) - back, 0)
    return forward, backward


def _keyed(docs: DataFrame) -> DataFrame:
    """docs with __wc_d (order of ids), __wc_h (hash of text) and __wc_copy: whether another row of the same two is the first.

    Only where rows share both are all rows written once with a number, which tells them apart.
    """
    kind = docs.schema["doc_id"].dataType
    order = F.col("doc_id").cast("long") if isinstance(kind, (T.ByteType, T.ShortType, T.IntegerType, T.LongType)) else F.xxhash64(F.col("doc_id").cast("string"))
    d = F.when(F.col("doc_id").isNull(), F.lit(-(2**63))).otherwise(order)
    keys = ["__wc_d", "__wc_h"]
    keyed = docs.withColumns({"__wc_d": d, "__wc_h": F.xxhash64(F.coalesce("text", F.lit("")))})
    shared = written(keyed.groupBy(*keys).agg(F.count(F.lit(1)).alias("n")).where("n > 1").drop("n"), "shared")
    if shared.isEmpty():
        return keyed.withColumn("__wc_copy", F.lit(False))
    numbered = written(keyed.withColumn("__wc_k", F.monotonically_increasing_id()), "keyed")
    first = numbered.join(shared, keys, "left_semi").groupBy(*keys).agg(F.min("__wc_k").alias("__wc_first"))
    return numbered.join(first, keys, "left").withColumn("__wc_copy", F.coalesce(F.col("__wc_k") != F.col("__wc_first"), F.lit(False))).drop("__wc_k", "__wc_first")


def _lines(keyed: DataFrame, least: int) -> DataFrame:
    """d, h: doc_id and hash of the text; p: which of the lines with a word; a, b: line id; f, g: stretch lengths."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        import numpy as np
        import xxhash

        drop_kept()
        for batch in batches:
            ids, hashes, texts = batch.column(0).to_pylist(), batch.column(1).to_pylist(), batch.column(2)
            out: list[list] = [[] for _ in range(7)]
            digests: list[bytes] = []
            for d, h, t in zip(ids, hashes, texts):
                lines = [x for x in (line.strip(b" \t\v\f\r") for line in (t.as_py() or "").encode().split(b"\n")) if x]
                if not lines:
                    continue
                forward, backward = _stretches([len(x.split()) for x in lines], least)
                if not forward.any():
                    continue  # fewer words than a run needs
                n = len(lines)
                digests += [xxhash.xxh3_128_digest(x) for x in lines]
                out[0] += [d] * n
                out[1] += [h] * n
                out[2].append(np.arange(n, dtype=np.int32))
                out[5].append(forward.astype(np.int32))
                out[6].append(backward.astype(np.int32))
            ab = np.frombuffer(b"".join(digests), dtype=np.int64).reshape(-1, 2)
            join = lambda x: np.concatenate(x) if x else np.zeros(0, np.int32)
            yield pa.RecordBatch.from_arrays([pa.array(out[0], pa.int64()), pa.array(out[1], pa.int64()), pa.array(join(out[2])), pa.array(ab[:, 0].copy()), pa.array(ab[:, 1].copy()), pa.array(join(out[5])), pa.array(join(out[6]))], names=list("dhpabfg"))

    ship(keyed.sparkSession)
    return keyed.select("__wc_d", "__wc_h", "text").mapInArrow(run, "d long, h long, p int, a long, b long, f int, g int")


def _looked_up(rows: DataFrame, table: DataFrame, keys: list[str]) -> DataFrame:
    """rows joined with a written table of their keys, each with its number n of rows; the few hot ones are broadcast."""
    hot = F.col("n") > (table.agg(F.sum("n")).first()[0] or 0) / HOT_SHARE  # holds for fewer than HOT_SHARE rows
    often, seldom = F.broadcast(table.where(hot).drop("n")), table.where(~hot).drop("n")
    return rows.join(often, keys).unionByName(rows.join(often.select(*keys), keys, "left_anti").join(seldom, keys))


def _ranked(rows: DataFrame, keys: list[str], label: str, *also: str) -> DataFrame:
    """Positions whose keys occur twice or more, with r: a number that grows with the keys."""
    classes = rows.groupBy(*keys).agg(F.count(F.lit(1)).alias("n")).where("n > 1")
    # ids of range-sorted rows keep their order; written once, so that they stay
    named = written(classes.repartitionByRange(*keys).sortWithinPartitions(*keys).withColumn("r0", F.monotonically_increasing_id()), f"{label}-names")
    ranked = _looked_up(rows, named, keys).select(*_POS, F.col("r0").alias("r"), *also)
    return written(ranked.dropDuplicates(list(_POS)) if also else ranked, label)  # rows of the same id and text share positions


def repeated_stretches(keyed: DataFrame, min_words: int = MIN_WORDS) -> DataFrame:
    """(d, h, start, stop): stretches of lines, [start, stop), of at least min_words words that occur earlier."""
    lines = written(_lines(keyed, min_words), "lines")
    level = _ranked(lines, ["a", "b"], "rank0", "f", "g")
    most = level.agg(F.max(F.greatest("f", "g"))).first()[0] or 0
    stretches = level.select(*_POS, F.explode(F.array(F.struct(F.col("p").alias("start"), F.col("f").alias("m"), F.lit(0).alias("way")), F.struct((F.col("p") - F.col("g") + 1).alias("start"), F.col("g").alias("m"), F.lit(1).alias("way")))).alias("s"))
    stretches = stretches.select("d", "h", F.col("s.start").alias("p"), F.col("s.m").alias("m"), "s.way").where("m > 0")
    found = None
    t = 0
    while 2**t <= most:
        # stretches of 2**t to 2**(t+1)-1 lines: two ranks of this level that overlap name their interval
        here = stretches.where(f"m >= {2**t} AND m < {2 ** (t + 1)}")
        left = level.select(*_POS, "r")
        right = level.select("d", "h", F.col("p").alias("q"), F.col("r").alias("s"))
        pairs = written(here.join(left, list(_POS)).withColumn("q", F.col("p") + F.col("m") - 2**t).join(right, ["d", "h", "q"]).drop("q"), f"stretches{t}")
        keys = ["way", "m", "r", "s"]
        firsts = written(pairs.groupBy(*keys).agg(F.min(F.struct(*_POS)).alias("first"), F.count(F.lit(1)).alias("n")).where("n > 1"), f"intervals{t}")
        later = _looked_up(pairs, firsts, keys).where(F.struct(*_POS) > F.col("first")).select("d", "h", F.col("p").alias("start"), (F.col("p") + F.col("m")).alias("stop"))
        found = later if found is None else found.union(later)
        t += 1
        if 2**t <= most:
            shifted = right.select("d", "h", (F.col("q") - 2 ** (t - 1)).alias("p"), "s")
            level = _ranked(written(left.join(shifted, list(_POS)), f"pairs{t}"), ["r", "s"], f"rank{t}")
    return found if found is not None else keyed.sparkSession.createDataFrame([], "d long, h long, start int, stop int")


def dedup_lines(docs: DataFrame, min_words: int = MIN_WORDS) -> DataFrame:
    """docs' columns (text without later copies of repeated runs), and n_lines, n_deleted (long), runs array<struct<start, stop>>.

    runs: the merged maximal runs that went, as ordinals of lines with a word.  Columns of these names are replaced.
    """
    docs = docs.drop("n_lines", "n_deleted", "runs")
    keyed = _keyed(docs)
    spans = repeated_stretches(keyed, min_words).groupBy("d", "h").agg(F.sort_array(F.collect_set(F.struct("start", "stop"))).alias("__wc_runs"))
    spans = spans.select(F.col("d").alias("__wc_d"), F.col("h").alias("__wc_h"), "__wc_runs")
    joined = keyed.join(spans, ["__wc_d", "__wc_h"], "left").select(*[f"`{c}`" for c in docs.columns], "__wc_runs", "__wc_copy")
    names = [*docs.columns, "n_lines", "n_deleted", "runs"]
    schema = extended(docs.schema, "n_lines long, n_deleted long, runs array<struct<start:int,stop:int>>")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            texts, runs, copies = (batch.column(c).to_pylist() for c in ("text", "__wc_runs", "__wc_copy"))
            n_lines, n_deleted, merged = [], [], []
            for i, (text, spans, copy) in enumerate(zip(texts, runs, copies)):
                if copy and len((text or "").encode().split()) >= min_words:
                    spans = [{"start": 0, "stop": text.count("\n") + 1}]
                texts[i], n, k, m = _without(text, spans)
                n_lines.append(n)
                n_deleted.append(k)
                merged.append(m)
            columns = [pa.array(texts, pa.string()) if c == "text" else batch.column(c) for c in docs_columns]
            columns += [pa.array(n_lines, pa.int64()), pa.array(n_deleted, pa.int64()), pa.array(merged, pa.list_(pa.struct([("start", pa.int32()), ("stop", pa.int32())])))]
            yield pa.RecordBatch.from_arrays(columns, names=names)

    docs_columns = docs.columns
    return joined.mapInArrow(run, schema)


def _without(text: str | None, spans: list | None) -> tuple:
    """The text left, its lines with a word, how many went, and the merged runs."""
    merged: list[dict] = []
    for s in spans or []:
        if merged and s["start"] <= merged[-1]["stop"]:
            merged[-1]["stop"] = max(merged[-1]["stop"], s["stop"])
        else:
            merged.append({"start": s["start"], "stop": s["stop"]})
    lines = (text or "").split("\n")
    gone = [False] * len(lines)
    ordinal, at, dead = -1, 0, False
    for i, line in enumerate(lines):
        if line.strip(" \t\v\f\r"):
            ordinal += 1
            while at < len(merged) and merged[at]["stop"] <= ordinal:
                at += 1
            dead = at < len(merged) and merged[at]["start"] <= ordinal
        gone[i] = dead
    left = "\n".join(x for x, g in zip(lines, gone) if not g) if merged else text
    for m in merged:
        m["stop"] = min(m["stop"], ordinal + 1)
    return left, ordinal + 1, sum(m["stop"] - m["start"] for m in merged), merged


def op2_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every document: doc_id, its lines with a word, how many were deleted, the runs deleted, and the text left."""
    return dedup_lines(documents(spark, sf_dir)).select("doc_id", "n_lines", "n_deleted", "runs", F.col("text").alias("text_left"))


QUERIES = {"op2_line_dedup": op2_line_dedup}
