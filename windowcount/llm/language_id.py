"""Language identification by words first, with backoff to ever shorter character n-grams.

Training counts words and character n-grams (orders 4 to 1, word ends marked) by language over labelled rows, at most
about `SAMPLE_DOCS` of them (documented bound; picked by a hash of doc_id), and keeps the most frequent `WORDS` words and
`GRAMS` n-grams of each order for each language, so the model has a fixed bound per language and can be broadcast.

A word in the table counts with its log frequency in every language.  Any other word backs off: the longest order of which
the model knows an n-gram gives the word's mean n-gram log frequency, weighted less for each step down.  A text's
evidence is the sum over its words.

Defined results: null text or a text without letters: `und`, score 0.  Ties go to the first language in order.  Words that
no order knows say nothing.  No labelled rows: every text is `und`.  Repeated rows: each by itself.  Null doc_id: held_out false,
and not trained on.
"""

from __future__ import annotations

import math
import re
from collections import Counter
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ._common import documents, drop_kept, extended, plain, ship, written

SAMPLE_DOCS = 20_000
WORDS = 10_000
GRAMS = 4_000
ORDERS = (4, 3, 2, 1)
STEP_DOWN = 0.4
COUNTED_AT_ONCE = 2_000  # rows, in a task's own counting
SURE = 0.5  # the pipeline rejects scores below
CACHE_WORDS = 150_000
ROWS_A_PART = 20_000  # of a table of words or n-grams, ranked in one task
_WORD = re.compile(r"[^\W\d_]+")


def is_training(doc_id):
    return F.crc32(doc_id.cast("string")) % 3 != 1


def words_of(text: str) -> list[str]:
    return _WORD.findall(text.lower())


def grams_of(word: str, order: int) -> list[str]:
    marked = f"<{word}>"
    return [marked[i : i + order] for i in range(len(marked) - order + 1)]


def _counts(rows: DataFrame) -> DataFrame:
    """(lang, k, gram, n): k = 0 for words, else the order; summed in each task before the shuffle."""
    ship(rows.sparkSession)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        drop_kept()
        for batch in (whole.slice(at, COUNTED_AT_ONCE) for whole in batches for at in range(0, whole.num_rows, COUNTED_AT_ONCE)):
            seen: dict[str, Counter] = {}
            for lang, text in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist()):
                seen.setdefault(lang, Counter()).update(words_of(text))
            for lang, words in seen.items():
                tables = [(0, words)]
                for k in ORDERS:
                    grams: Counter = Counter()
                    for w, n in words.items():
                        for g in grams_of(w, k):
                            grams[g] += n
                    tables.append((k, grams))
                for k, table in tables:
                    yield pa.RecordBatch.from_arrays([pa.array([lang] * len(table)), pa.array([k] * len(table), pa.int32()), pa.array(list(table), pa.string()), pa.array(list(table.values()), pa.int64())], names=["lang", "k", "gram", "n"])

    return rows.mapInArrow(run, "lang string, k int, gram string, n long").groupBy("lang", "k", "gram").agg(F.sum("n").alias("n"))


def train(docs: DataFrame, sample_docs: int = SAMPLE_DOCS, words: int = WORDS, grams: int = GRAMS) -> dict:
    """The model from labelled training rows: languages, the row of each known word ("=word") or n-gram, and the rows of log
    frequencies by language."""
    rows = plain(docs, "doc_id", "lang", "text").where(is_training(F.col("doc_id")) & F.col("lang").isNotNull() & F.col("doc_id").isNotNull())
    n = rows.select("lang").count()
    parts = 1_000_000
    share = min(parts, math.ceil(parts * sample_docs / max(n, 1)))
    sample = rows.where(F.pmod(F.xxhash64(F.col("doc_id").cast("string")), F.lit(parts)) < share).select("lang", "text")
    counts = written(_counts(sample), "language")
    # the most frequent ones of each (lang, k): first in salted parts, so that a long table is no single task's
    sized = counts.groupBy("lang", "k").agg(F.sum("n").alias("total"), F.count(F.lit(1)).alias("c"))  # five rows a language
    salted = counts.join(F.broadcast(sized), ["lang", "k"]).withColumn("salt", F.pmod(F.xxhash64("gram"), F.ceil(F.col("c") / ROWS_A_PART)).cast("int"))
    most = F.when(F.col("k") == 0, words).otherwise(grams)
    top = salted
    for by in (["lang", "k", "salt"], ["lang", "k"]):
        top = top.withColumn("at", F.row_number().over(Window.partitionBy(*by).orderBy(F.desc("n"), "gram"))).where(F.col("at") <= most)
    table = top.select("lang", "k", "gram", F.log(F.col("n") / F.col("total")).alias("p"), "total").collect()  # bounded: languages x (words + 4 x grams)
    langs = sorted({r["lang"] for r in table})
    at = {lang: i for i, lang in enumerate(langs)}
    floor = {(r["lang"], r["k"]): math.log(0.3 / r["total"]) for r in table}
    known: dict[str, int] = {}
    rows: list[list[float]] = []
    for r in table:
        name = r["gram"] if r["k"] else f"={r['gram']}"
        if name not in known:
            known[name] = len(rows)
            rows.append([floor.get((lang, r["k"]), -20.0) for lang in langs])
        rows[known[name]][at[r["lang"]]] = r["p"]
    return {"langs": langs, "known": known, "rows": rows}


def word_evidence(model: dict, word: str) -> list[float]:
    """Log evidence for each language, less its mean."""
    known = model["known"]
    at, weight = known.get(f"={word}"), 1.0
    row = None if at is None else model["rows"][at]
    if row is None:
        for order in ORDERS:
            rows = [known[g] for g in grams_of(word, order) if g in known]
            if rows:
                row = [sum(column) / len(rows) for column in zip(*[model["rows"][i] for i in rows])]
                break
            weight *= STEP_DOWN
    if row is None:
        return [0.0] * len(model["langs"])
    mean = sum(row) / len(row)
    return [weight * (x - mean) for x in row]


def predict_text(model: dict, text: str | None, evidence=None) -> tuple[str, float]:
    words = words_of(text or "")
    # a "word" may be of other numbers alone, such as superscripts
    if not any(c.isalpha() for w in words for c in w) or not model["langs"]:
        return "und", 0.0
    if evidence is None:
        rows = [word_evidence(model, w) for w in words]
        sums = [math.fsum(c) for c in zip(*rows)]
    else:
        sums = evidence(words)
    scaled = [s / math.sqrt(len(words)) for s in sums]
    top = max(scaled)
    best = scaled.index(top)
    return model["langs"][best], 1 / math.fsum(math.exp(s - top) for s in scaled)


class _Cache(dict):
    """word -> row of a matrix of evidence; bounded."""

    def __init__(self, model: dict):
        import numpy as np

        super().__init__()
        self.model, self.rows = model, np.zeros((CACHE_WORDS, len(model["langs"])))

    def __missing__(self, word: str) -> int:
        at = len(self)
        self.rows[at] = word_evidence(self.model, word)
        self[word] = at
        return at

    def sums(self, words: list[str]) -> list[float]:
        total = 0
        for at in range(0, len(words), CACHE_WORDS // 2):
            part = words[at : at + CACHE_WORDS // 2]
            if len(self) + len(part) > CACHE_WORDS:
                self.clear()
            total = total + self.rows[list(map(self.__getitem__, part))].sum(0)
        return total.tolist()


def predict(docs: DataFrame, model: dict) -> DataFrame:
    """docs with lang_pred and score; all other columns stay.  Only the text is looked at."""
    spark = docs.sparkSession
    ship(spark)
    shared = spark.sparkContext.broadcast(model)  # bounded, see train()
    names = [c for c in docs.columns if c not in ("lang_pred", "score")]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        drop_kept()
        cache = _Cache(shared.value)
        for batch in batches:
            found = [predict_text(shared.value, t.as_py(), cache.sums) for t in batch.column("text")]
            extra = [pa.array([f[0] for f in found], pa.string()), pa.array([f[1] for f in found], pa.float64())]
            yield pa.RecordBatch.from_arrays([*[batch.column(c) for c in names], *extra], names=[*names, "lang_pred", "score"])

    kept = docs.select([f"`{c}`" for c in names])
    return kept.mapInArrow(run, extended(kept.schema, "lang_pred string, score double"))


def op5_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = documents(spark, sf_dir)
    out = predict(docs.select("doc_id", "text"), train(docs))
    return out.select("doc_id", F.coalesce(~is_training(F.col("doc_id")), F.lit(False)).alias("held_out"), "lang_pred", "score")


QUERIES = {"op5_language_id": op5_language_id}
