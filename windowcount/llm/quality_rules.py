"""Quality by weak supervision: rules vote or abstain, expectation-maximisation weighs them.

Each rule votes good (1), bad (0) or abstains (-1) on a document's statistics; some rules are strict, some fire on a few of a
hundred good documents too.  The votes of all documents are counted by pattern (at most 3**rules patterns, whatever the input),
and a two-class model with vote probabilities for every rule and class is fitted to the pattern counts by EM.  EM starts from
agreement: documents on which two rules or more vote bad are called bad.  From there it finds by itself how often each rule is
wrong, so that one bad vote of a rule that often stands alone does not drop a document, and two weak ones that seldom meet on
good documents do.  An abstention says nothing.  A document's posterior probability of being good replaces the "all rules must
pass" filter.  Pseudo-counts, a small share of the corpus, only keep rates of rules without votes defined.

Defined results: null or empty text: all statistics zero, base_failed true.  Repeated rows and ties: each row by itself;
posterior of exactly one half is kept.  Empty table: empty result.
"""

from __future__ import annotations

import re
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ._common import documents, extended, plain, ship, written

PRIOR_SHARE = 0.01  # of the corpus, as pseudo-counts of the rates below
FALSE_ALARM = 0.02  # a rule's bad votes on good documents, before any are counted
HIT = 0.3  # and on bad documents
PRIOR_GOOD = 0.85
AGREE = 2  # bad votes from which EM starts to call a document bad
KEEP_FROM = 0.5
STATS = ("n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "n_lines", "n_letters", "n_upper", "n_marks", "n_distinct", "n_short", "n_bare", "n_ends")
_BLANKS = b" \t\n\v\f\r"
_SYMBOLS = b"#*$%&|<>"


def _ratio(a: str, b: str):
    return F.col(a) / F.greatest(F.col(b), F.lit(1))


def _two_sided(share, bad_from: float, good_to: float):
    return F.when(share >= bad_from, 0).when(share <= good_to, 1).otherwise(-1)


def rules() -> dict:
    """name -> vote column over the statistics."""
    words, chars = F.col("n_words"), F.col("word_chars")
    ends, lines = _ratio("n_ends", "n_words"), _ratio("n_words", "n_lines")
    between = lambda x, low, high: (x >= low) & (x <= high)
    return {
        "symbols": _two_sided(_ratio("n_symbols", "n_words"), 0.10, 0.02),
        "bare_marks": _two_sided(_ratio("n_bare", "n_words"), 0.15, 0.03),
        "repeats": _two_sided(_ratio("n_repeat_words", "n_words"), 0.15, 0.05),
        "dup_lines": F.when((F.col("n_dup_lines") >= 2) & (_ratio("n_dup_lines", "n_lines") >= 0.2), 0).when((F.col("n_dup_lines") == 0) & (F.col("n_lines") >= 3), 1).otherwise(-1),
        "capitals": F.when(F.col("n_letters") == 0, 0).otherwise(_two_sided(_ratio("n_upper", "n_letters"), 0.2, 0.08)),
        "marks": _two_sided(_ratio("n_marks", "n_words"), 0.3, 0.05),
        "variety": F.when(F.col("n_distinct") < 0.3 * words, 0).when(F.col("n_distinct") >= 0.5 * words, 1).otherwise(-1),
        "word_length": F.when((chars > 6.5 * words) | (chars < 4.2 * words), 0).when(between(chars, 4.7 * words, 5.6 * words), 1).otherwise(-1),
        "short_words": F.when(_ratio("n_short", "n_words") < 0.15, 0).when(_ratio("n_short", "n_words") >= 0.25, 1).otherwise(-1),
        "sentence_ends": F.when((ends < 0.05) | (ends > 0.3), 0).when(between(ends, 0.06, 0.2), 1).otherwise(-1),
        "long_lines": F.when(lines >= 90, 0).when(lines <= 70, 1).otherwise(-1),
    }


def text_stats(text: str) -> tuple:
    """STATS of one text."""
    import numpy as np

    raw = text.encode()
    words = raw.split()  # bytes split at blank and 9 to 13 only
    n = len(words)
    chars = len(text) - sum(map(raw.count, (bytes([b]) for b in _BLANKS)))
    symbols = len(raw) - len(raw.translate(None, _SYMBOLS))
    lines = [x for x in raw.split(b"\n") if x.strip(b" \t\v\f\r")]
    number: dict[bytes, int] = {}
    ids = np.fromiter((number.setdefault(w, len(number)) for w in words), np.int64, n)
    repeated = 0
    if n >= 3:
        base = len(number)
        _, where, counts = np.unique((ids[:-2] * base + ids[1:-1]) * base + ids[2:] if base < 2_000_000 else _triple(ids), return_inverse=True, return_counts=True)
        twice = counts[where] > 1
        covered = np.zeros(n, bool)
        for k in range(3):
            covered[k : n - 2 + k] |= twice
        repeated = int(covered.sum())
    letters = len(_LETTER.sub("", text))
    upper = letters - len(_LETTER.sub("", _UPPER.sub("", text)))
    marks = raw.count(b"!") + raw.count(b"?")
    times = np.bincount(ids, minlength=len(number))
    brief = [(w, int(times[i])) for w, i in number.items() if len(w) <= 3]
    bare = sum(k for w, k in brief if not _ALNUM.search(w))
    return n, chars, symbols, len(lines) - len(set(lines)), repeated, len(lines), letters, upper, marks, len(number), sum(k for _, k in brief), bare, marks + raw.count(b".")


def _triple(ids):
    """Numbers of three-word windows where three word numbers do not fit one integer."""
    import numpy as np

    _, pair = np.unique(ids[:-1] * (ids.max() + 1) + ids[1:], return_inverse=True)
    return pair[:-1] * (ids.max() + 1) + ids[2:]


_ALNUM = re.compile(rb"[0-9A-Za-z\x80-\xff]")
_LETTER = re.compile(r"[\W\d_]+")
_UPPER = re.compile("[A-ZÀ-ÖØ-ÞΑ-ΡΣ-ΩА-Я]+")


def statistics(docs: DataFrame) -> DataFrame:
    """doc_id and STATS (long) of every row."""
    ship(docs.sparkSession)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            rows = [text_stats(t.as_py()) for t in batch.column(1)]
            columns = zip(*rows) if rows else [[] for _ in STATS]
            yield pa.RecordBatch.from_arrays([batch.column(0), *[pa.array(c, pa.int64()) for c in columns]], names=["doc_id", *STATS])

    schema = extended(docs.select("doc_id").schema, ", ".join(f"{name} long" for name in STATS))
    return plain(docs, "doc_id", "text").mapInArrow(run, schema)


def fit(patterns: list[tuple[tuple[int, ...], int]], n_rules: int, rounds: int = 300, tolerance: float = 1e-9) -> dict:
    """EM over (votes, count): {"good": class prior, "vote": [rule][class][vote given that it votes]} with class 1 = good."""
    import numpy as np

    votes = np.array([p for p, _ in patterns], dtype=np.int64).reshape(-1, n_rules)
    counts = np.array([c for _, c in patterns], dtype=float)
    total = max(counts.sum(), 1.0)
    strength = PRIOR_SHARE * total
    pseudo = strength * np.array([[[HIT, 1 - HIT], [FALSE_ALARM, 1 - FALSE_ALARM]]] * n_rules)
    said = np.stack([votes == 0, votes == 1], 2).astype(float)  # an abstention is in neither
    post = ((votes == 0).sum(1) < AGREE).astype(float)
    for _ in range(rounds):
        weight = np.stack([1 - post, post], 1) * counts[:, None]
        vote = np.einsum("prv,pc->rcv", said, weight) + pseudo
        vote /= vote.sum(2, keepdims=True)
        good = float((weight[:, 1].sum() + PRIOR_GOOD * strength) / (total + strength))
        like = np.einsum("prv,rcv->pc", said, np.log(vote)) + np.log([1 - good, good])
        after = 1 / (1 + np.exp(np.clip(like[:, 0] - like[:, 1], -700, 700)))
        moved = np.abs(after - post).max() if len(post) else 0.0
        post = after
        if moved <= tolerance:
            break
    return {"good": good, "vote": vote.tolist()}


def accuracies(model: dict) -> list[float]:
    """For each rule, how often it is right when it votes."""
    out = []
    for bad, good in model["vote"]:
        right = (1 - model["good"]) * bad[0] + model["good"] * good[1]
        said = (1 - model["good"]) * (bad[0] + bad[1]) + model["good"] * (good[0] + good[1])
        out.append(right / said if said else 0.5)
    return out


def vote_patterns(stats: DataFrame) -> list[tuple[tuple[int, ...], int]]:
    """Counts of vote patterns: at most 3**rules rows, so they may come to the driver."""
    names = list(rules())
    voted = stats.select(*[v.alias(n) for n, v in rules().items()])
    return [(tuple(r[n] for n in names), r["n"]) for r in voted.groupBy(*names).agg(F.count(F.lit(1)).alias("n")).collect()]


def posterior(model: dict):
    """Column: probability of good, from the votes and the fitted log-odds."""
    import math

    odds = F.lit(math.log(model["good"] / (1 - model["good"])))
    for (bad, good), vote in zip(model["vote"], rules().values()):
        weight = [math.log(g / b) for b, g in zip(bad, good)]
        odds = odds + F.when(vote == 0, weight[0]).when(vote == 1, weight[1]).otherwise(0.0)
    return 1 / (1 + F.exp(-odds))


def assess(docs: DataFrame, model: dict | None = None, keep_from: float = KEEP_FROM) -> DataFrame:
    """doc_id, STATS, base_failed, quality (posterior), kept.  Fits the model on all rows unless one is given."""
    stats = written(statistics(docs), "quality") if model is None else statistics(docs)
    model = model or fit(vote_patterns(stats), len(rules()))
    base = (F.col("n_words") < 50) | (100 * F.col("n_repeat_words") > 50 * F.col("n_words"))
    return stats.withColumn("base_failed", base).withColumn("quality", posterior(model)).withColumn("kept", ~F.col("base_failed") & (F.col("quality") >= keep_from))


def op4_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    return assess(documents(spark, sf_dir)).select("doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept", "quality")


QUERIES = {"op4_quality_rules": op4_quality_rules}
