"""Packing token sequences by length patterns fitted with non-negative least squares.

Documents become pieces of at most `CAPACITY` tokens.  Only the histogram of piece lengths (at most CAPACITY numbers) goes to
the driver.  There, patterns of one to four lengths that fill a sequence exactly are enumerated, their repeat counts are
fitted to the histogram by non-negative least squares (accelerated projected gradient), rounded down so that no length is
used more often than it occurs, and the residual is packed best-fit-decreasing in run-length form: equal bins move together,
so the work and the plan depend on the number of lengths, not of pieces.  The plan says for ranges of ranks within a length
which sequence and which offset they get.  Ranks are made in salted groups of about `RANK_GROUP` pieces, so a length that holds
a third of all pieces is no single task's.

Defined results: null or empty text is one piece with the end id alone.  Repeated rows are packed each.  Equal lengths are
ranked by salt, doc_id and piece.  Empty table: empty result.
"""

from __future__ import annotations

import json
import zlib
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ._common import documents, extended, per_worker, plain, ship, written

CAPACITY = 2048
END_ID = 0
RANK_GROUP = 50_000
TABLE_ROWS = 300_000
ENCODED_AT_ONCE = 20_000
LONGEST_KEPT = 64
BLOCK_BYTES = 6 << 20  # of text that Arrow numbers at once
LETTERS = "A-Za-z\u00c0-\u00d6\u00d8-\u00f6\u00f8-\u00ff"
MARKS = r"[!-/:-@\[-`{-~]"  # ASCII: none of them is joined with a letter by normalization
CHOICES = 48  # patterns of three and of four lengths tried for each longest length and second length spread


def default_tokenizer() -> str:
    from windowcount import _tokenizer_assets

    return _tokenizer_assets.path("word_bpe_49k.json")


# The settings of a tokenizer of which words may be encoded apart and folded (see WordTable).
_SPLIT = r"'s|'t|'re|'ve|'m|'ll|'d|[\p{L}]+|[\p{N}]|[^\s\p{L}\p{N}]+"
_FOLDS = [{"type": "NFC"}, {"type": "Replace", "pattern": {"Regex": r"\s+"}, "content": " "}, {"type": "Lowercase"}]


def separable(path: str) -> bool:
    """The tokenizer's file says that it lowers letters, drops white space and never joins what lies on both sides of it."""
    with open(path, encoding="utf-8") as f:
        about = json.load(f)
    split = ((about.get("pre_tokenizer") or {}).get("pretokenizers") or [{}])[0]
    drops = split.get("type") == "Split" and split.get("pattern") == {"Regex": _SPLIT} and split.get("behavior") == "Removed" and split.get("invert") is True
    return drops and (about.get("normalizer") or {}).get("normalizers") == _FOLDS and all("<|" in t["content"] for t in about.get("added_tokens", []))


class WordTable:
    """word without ASCII blanks -> its ids as little-endian uint32 bytes, for the words seen last.

    Where the tokenizer's splitting pattern never crosses white space and drops it, words are encoded apart; texts are
    encoded whole with any other tokenizer.  Whole blocks of texts are encoded at once: Arrow numbers the block's distinct words, only these are looked up here, and the ids are
    joined back by position.  Two generations of at most TABLE_ROWS words bound the memory.
    """

    def __init__(self, path: str):
        from tokenizers import Tokenizer

        self.model = Tokenizer.from_file(path)
        self.by_word = separable(path)
        self.young: dict[str, bytes] = {}
        self.old: dict[str, bytes] = {}

    def ids(self, words: list[str]) -> list[bytes]:
        """The ids of distinct words."""
        out = list(map(self.young.get, words))
        absent = [i for i, found in enumerate(out) if found is None]
        if absent and self.old:
            for i in absent:
                out[i] = self.old.get(words[i])
            self._keep([(words[i], out[i]) for i in absent if out[i] is not None])
            absent = [i for i in absent if out[i] is None]
        for at in range(0, len(absent), ENCODED_AT_ONCE):
            part = absent[at : at + ENCODED_AT_ONCE]
            some = [words[i] for i in part]
            found = self._encoded(some)
            for i, ids in zip(part, found):
                out[i] = ids
            self._keep([(w, ids) for w, ids in zip(some, found) if len(w) <= LONGEST_KEPT])
        return out

    def _keep(self, pairs: list[tuple[str, bytes]]) -> None:
        for at in range(0, len(pairs), ENCODED_AT_ONCE):
            part = pairs[at : at + ENCODED_AT_ONCE]
            if len(self.young) + len(part) > TABLE_ROWS:
                self.old, self.young = self.young, {}
            self.young.update(part)

    def _encoded(self, words: list[str]) -> list[bytes]:
        """All words in one call, one blank between; each id belongs to the word in which it starts."""
        import numpy as np

        found = self.model.encode(" ".join(words), add_special_tokens=False)
        starts = np.fromiter((o[0] for o in found.offsets), np.int64, len(found.ids))
        cuts = np.searchsorted(starts, np.cumsum([len(w) + 1 for w in words])).tolist()
        raw = np.asarray(found.ids, "<u4").tobytes()
        return [raw[4 * a : 4 * b] for a, b in zip([0, *cuts], cuts)]

    def block(self, texts: pa.Array) -> tuple:
        """(all ids of the block one after another, where each text's ids begin and the last one's end)."""
        import numpy as np
        import pyarrow.compute as pc

        if not self.by_word:
            found = [e.ids for e in self.model.encode_batch(texts.to_pylist(), add_special_tokens=False)]
            return np.array([i for ids in found for i in ids], "<u4"), np.concatenate([[0], np.cumsum([len(ids) for ids in found])]).astype(np.int64)
        # neither changes an id, both let more words be equal: A-Z is lowered by the tokenizer too (but for its special
        # tokens, which start with "<|"), and a mark behind a letter always begins a token of its own
        marks = "[.,]"
        if not pc.any(pc.match_substring(texts, "<|")).as_py():
            texts, marks = pc.ascii_lower(texts), MARKS
        texts = pc.replace_substring_regex(texts, rf"([{LETTERS}])({marks})", r"\1 \2")
        lists = pc.ascii_split_whitespace(texts)  # empty words have no ids
        words = lists.flatten().dictionary_encode()
        packed = self.ids(words.dictionary.to_pylist())
        sizes = np.fromiter(map(len, packed), np.int64, len(packed)) // 4
        flat = np.frombuffer(b"".join(packed), "<u4")
        code = words.indices.to_numpy(zero_copy_only=False)
        n = sizes[code] if len(code) else np.zeros(0, np.int64)
        ends = np.cumsum(n)
        shift = (np.cumsum(sizes) - sizes)[code] - (ends - n) if len(code) else n
        ids = flat[np.arange(ends[-1] if len(ends) else 0) + np.repeat(shift, n)]
        word_at = np.concatenate([[0], np.cumsum(pc.list_value_length(lists).to_numpy(zero_copy_only=False))]).astype(np.int64)
        return ids, np.concatenate([[0], ends])[word_at]


def blocks(batch: pa.RecordBatch, column: int, most: int = BLOCK_BYTES) -> Iterator[pa.RecordBatch]:
    """Slices of about `most` bytes of text, one row at least."""
    import numpy as np
    import pyarrow.compute as pc

    at = np.cumsum(pc.binary_length(batch.column(column)).to_numpy(zero_copy_only=False)) // most
    cuts = [0, *(np.flatnonzero(np.diff(at)) + 1).tolist(), batch.num_rows]
    for low, high in zip(cuts, cuts[1:]):
        if high > low:
            yield batch.slice(low, high - low)


def pieces(docs: DataFrame, tokenizer_path: str | None = None, capacity: int = CAPACITY, keep_ids: bool = False) -> DataFrame:
    """(doc_id, piece, start, length, ids_crc32[, ids]): every document's ids and the end id, cut only where longer."""
    path = tokenizer_path or default_tokenizer()
    ship(docs.sparkSession)
    end = END_ID.to_bytes(4, "little")

    def cut(part: pa.RecordBatch, table: WordTable) -> pa.RecordBatch:
        import numpy as np

        all_ids, at = table.block(part.column(1))
        raw = memoryview(all_ids).cast("B")
        row, piece, start, length, crc, kept = [], [], [], [], [], []
        for i, (low, high) in enumerate(zip(at[:-1].tolist(), at[1:].tolist())):
            n = high - low + 1
            for k, first in enumerate(range(0, n, capacity)):
                last = min(first + capacity, n)
                ids = raw[4 * (low + first) : 4 * (low + min(last, n - 1))]
                check = zlib.crc32(ids)
                row.append(i)
                piece.append(k)
                start.append(first)
                length.append(last - first)
                crc.append(zlib.crc32(end, check) if last == n else check)
                if keep_ids:
                    kept.append(np.frombuffer(bytes(ids) + end * (last == n), "<u4").astype(np.int32))
        columns = [part.column(0).take(pa.array(row, pa.int32())), pa.array(piece, pa.int32()), pa.array(start, pa.int64()), pa.array(length, pa.int64()), pa.array(crc, pa.int64())]
        names = ["doc_id", "piece", "start", "length", "ids_crc32"]
        if keep_ids:
            columns.append(pa.array(kept, pa.list_(pa.int32())))
            names.append("ids")
        return pa.RecordBatch.from_arrays(columns, names=names)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        table = per_worker(f"words {path}", lambda: WordTable(path))
        for batch in batches:
            for part in blocks(batch, 1):
                yield cut(part, table)

    return plain(docs, "doc_id", "text").mapInArrow(run, extended(docs.select("doc_id").schema, "piece int, start long, length long, ids_crc32 long" + ", ids array<int>" * keep_ids))


def length_patterns(histogram, capacity: int = CAPACITY):
    """Rows of up to four lengths (0: none) that occur and fill a sequence exactly."""
    import numpy as np

    there = np.flatnonzero(histogram)
    has = np.zeros(capacity + 1, bool)
    has[there] = True
    found = []
    if has[capacity]:
        found.append((capacity, 0, 0, 0))
    for a in there[there < capacity].tolist():
        if 2 * a >= capacity and has[capacity - a]:
            found.append((a, capacity - a, 0, 0))
        rest = capacity - a
        second = there[(there <= min(a, rest - 1)) & (there >= -(-rest // 2))]
        second = second[has[rest - second]]
        if 3 * a >= capacity:
            found += [(a, b, rest - b, 0) for b in _spread(second)]
        if 4 * a >= capacity:
            for b in _spread(there[(there <= min(a, rest - 2)) & (there >= -(-rest // 3))], CHOICES // 8):
                left = rest - b
                third = there[(there <= min(b, left - 1)) & (there >= -(-left // 2))]
                found += [(a, b, c, left - c) for c in _spread(third[has[left - third]], CHOICES // 8)]
    return np.array(sorted(set(found), reverse=True), np.int64).reshape(-1, 4)


def _spread(values, most: int = CHOICES) -> list[int]:
    """At most `most` of the values, evenly spread."""
    if len(values) <= most:
        return values.tolist()
    return [int(values[i * (len(values) - 1) // (most - 1)]) for i in range(most)]


def fit_repeats(patterns, histogram, rounds: int = 400):
    """x >= 0 that makes the lengths used by x patterns closest to the histogram (least squares)."""
    import numpy as np

    n = len(histogram)
    h = histogram.astype(float)
    h[0] = 0
    used = patterns > 0

    def lengths(x):
        out = np.bincount(patterns.ravel(), np.repeat(x, 4) * used.ravel(), n)
        out[0] = 0
        return out

    def back(r):
        return (r[patterns] * used).sum(1)

    v = np.ones(len(patterns))  # largest eigenvalue by power iteration gives the step
    for _ in range(20):
        v = back(lengths(v))
        norm = np.linalg.norm(v)
        v /= norm or 1
    step = 1 / max(1.1 * norm, 1e-9)
    x = y = np.zeros(len(patterns))
    t = 1.0
    for _ in range(rounds):
        after = np.maximum(0, y - step * back(lengths(y) - h))
        t_after = (1 + (1 + 4 * t * t) ** 0.5) / 2
        y = after + (t - 1) / t_after * (after - x)
        x, t = after, t_after
    return x


def plan(histogram, capacity: int = CAPACITY) -> tuple:
    """(rows, sequences): rows (length, first rank, end rank, sequence of the first rank, offset)."""
    import numpy as np

    left = np.array(histogram, np.int64)
    rank = np.zeros(capacity + 1, np.int64)
    rows: list[tuple[int, int, int, int, int]] = []
    sequences = 0
    patterns = length_patterns(left, capacity)
    if len(patterns):
        repeats = fit_repeats(patterns, left)
        for p in np.argsort(-repeats, kind="stable").tolist():
            parts = [int(v) for v in patterns[p] if v]
            n = int(min([np.floor(repeats[p] + 1e-6), *(left[v] // parts.count(v) for v in parts)]))
            if patterns[p][0] == capacity:
                n = int(left[capacity])
            if n <= 0:
                continue
            at = 0
            for v in parts:
                rows.append((v, int(rank[v]), int(rank[v]) + n, sequences, at))
                rank[v] += n
                left[v] -= n
                at += v
            sequences += n
    # best fit decreasing; a bin group is [bins, slots], slots are (length, first rank, offset)
    by_room: dict[int, list] = {}
    room_left = np.zeros(capacity + 1, bool)

    def keep(room: int, bins: int, slots: list) -> None:
        by_room.setdefault(room, []).append([bins, slots])
        room_left[room] = True

    for v in range(capacity, 0, -1):
        n = int(left[v])
        while n:
            fits = np.flatnonzero(room_left[v:])
            if len(fits):
                room = v + int(fits[0])
                bins, slots = by_room[room].pop()
                if not by_room[room]:
                    room_left[room] = False
                m = min(n, bins)
                if m < bins:
                    keep(room, bins - m, [(length, first + m, at) for length, first, at in slots])
                keep(room - v, m, [*slots, (v, int(rank[v]), capacity - room)])
                rank[v] += m
                n -= m
            else:
                each = min(capacity // v, n)
                bins = n // each
                keep(capacity - each * v, bins, [(v, int(rank[v]) + k * bins, k * v) for k in range(each)])
                rank[v] += bins * each
                n -= bins * each
    for groups in by_room.values():
        for bins, slots in groups:
            rows += [(length, first, first + bins, sequences, at) for length, first, at in slots]
            sequences += bins
    return sorted(rows), sequences


def pack(docs: DataFrame, tokenizer_path: str | None = None, capacity: int = CAPACITY, keep_ids: bool = False) -> DataFrame:
    """pieces() with sequence_id and offset: sequences of at most capacity tokens, gapless from 0."""
    import numpy as np

    spark = docs.sparkSession
    cut = written(pieces(docs, tokenizer_path, capacity, keep_ids), "pieces")
    counted = cut.groupBy("length").agg(F.count(F.lit(1)).alias("n")).collect()  # at most `capacity` rows
    histogram = np.zeros(capacity + 1, np.int64)
    for r in counted:
        histogram[r["length"]] = r["n"]
    rows, _ = plan(histogram, capacity)
    salts = spark.createDataFrame([(int(v), int(n) // RANK_GROUP + 1) for v, n in enumerate(histogram) if n] or [(0, 1)], "length long, salts int")
    salted = cut.join(F.broadcast(salts), "length").withColumn("salt", F.pmod(F.xxhash64("doc_id", "piece"), F.col("salts")).cast("int"))
    before = salted.groupBy("length", "salt").agg(F.count(F.lit(1)).alias("n"))
    before = before.withColumn("before", F.sum("n").over(Window.partitionBy("length").orderBy("salt")) - F.col("n")).drop("n")
    ranked = salted.withColumn("rank", F.row_number().over(Window.partitionBy("length", "salt").orderBy("doc_id", "piece", "ids_crc32")) - 1)
    ranked = ranked.join(before, ["length", "salt"]).withColumn("rank", F.col("rank") + F.col("before"))
    names = cut.columns
    table = spark.sparkContext.broadcast(np.array(rows, np.int64).reshape(-1, 5))  # bounded by the number of lengths
    ship(spark)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        wide = np.int64(1) << 45
        length, first, _, sequence, offset = table.value.T
        key = length * wide + first
        for batch in batches:
            rank = batch.column("rank").to_numpy(zero_copy_only=False)
            at = np.searchsorted(key, batch.column("length").to_numpy(zero_copy_only=False) * wide + rank, side="right") - 1
            placed = [pa.array(sequence[at] + rank - first[at]), pa.array(offset[at])]
            yield pa.RecordBatch.from_arrays([*[batch.column(c) for c in names], *placed], names=[*names, "sequence_id", "offset"])

    return ranked.select(*names, F.col("rank").cast("long")).mapInArrow(run, extended(cut.schema, "sequence_id long, offset long"))


def sequences(packed: DataFrame) -> DataFrame:
    """(sequence_id, tokens) of pack(..., keep_ids=True); one sequence holds at most capacity tokens."""
    parts = packed.groupBy("sequence_id").agg(F.sort_array(F.collect_list(F.struct("offset", "ids"))).alias("parts"))
    return parts.select("sequence_id", F.flatten(F.transform("parts", lambda p: p["ids"])).alias("tokens"))


def op7_best_fit_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pack(documents(spark, sf_dir))


QUERIES = {"op7_best_fit_packing": op7_best_fit_packing}
