"""SentencePiece encoding and decoding through tables of distinct marked words.

A text, its blanks written as the marker U+2581 and one marker put in front, is cut before every run of markers.  If no
piece of the vocabulary has a marker after another character, no merge can join two such chunks, so each chunk is segmented
alone, once for each table of distinct chunks, and the ids are joined back by position.  There are two kinds of table:

worker   each worker process keeps the chunks it has met, at most 2 * `TABLE_ROWS` of them in two generations; nothing is
         shuffled.  A chunk is segmented once a worker (and again if it was long unseen).
corpus   one table for all texts.  Texts are gathered into blocks of about `BLOCK_BYTES`; a block numbers its distinct chunks
         and keeps each text as numbers.  The blocks' chunks meet by one shuffle, sorted, so that each distinct chunk is
         segmented exactly once; the ids go back to the blocks.  A block's distinct chunks and its numbers are shuffled.

Vocabularies whose pieces do cross markers take whole texts as chunks, so the result is the library's in every case.

Defined results: null text = empty text = no ids, decoded "".  Repeated rows, ties and extra columns: one output row per
input row, other columns untouched.  Empty table: empty result.
"""

from __future__ import annotations

import re
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ._common import documents, extended, per_worker, plain, ship, written

MARK = "▁"
BLOCK_BYTES = 8 << 20  # of text
BLOCK_CHUNKS = 1 << 20
TABLE_ROWS = 150_000
LONGEST_KEPT = 64
TABLES = ("worker", "corpus")
_CHUNK = re.compile(f"{MARK}+[^{MARK}]*")
_BLOCK, _CODES, _CHUNKS, _AT, _PACKED = "__wc_block", "__wc_codes", "__wc_chunks", "__wc_at", "__wc_packed"


def default_model() -> str:
    from windowcount import _tokenizer_assets

    return _tokenizer_assets.path("piece_bpe_32k.model")


class Segmenter:
    """The library's model, and how texts are cut for it."""

    def __init__(self, path: str):
        import sentencepiece

        self.model = sentencepiece.SentencePieceProcessor(model_file=path)
        pieces = [self.model.id_to_piece(i) for i in range(self.model.get_piece_size())]
        self.separable = not any(MARK in p.lstrip(MARK) for p in pieces) and self._plain_normalizer()
        self.single = [self.model.piece_to_id(MARK)]

    def _plain_normalizer(self) -> bool:
        """The model keeps text as it is but for the marker and one mark in front."""
        probe = f" a  b\t ﬁ́e {MARK}c "
        return self.model.normalize(probe) == MARK + probe.replace(" ", MARK)

    def chunks(self, text: str) -> list[str]:
        if not text:
            return []
        if not self.separable:
            return [text]
        marked = text.replace(" ", MARK)
        if MARK * 2 in marked or marked[0] == MARK or marked[-1] == MARK:
            return _CHUNK.findall(MARK + marked)
        return [MARK + w for w in marked.split(MARK)]

    def segment(self, chunks: list[str]) -> list[bytes]:
        """The ids of each chunk as little-endian int32 bytes."""
        import numpy as np

        # one text a call: for a list of texts the library starts threads, which costs more than segmenting a word
        encode = self.model.encode
        if self.separable:  # the library puts the first marker in front by itself
            found = [self.single if c == MARK else encode(c[1:]) for c in chunks]
        else:
            found = [encode(c) for c in chunks]
        return [np.asarray(ids, dtype="<i4").tobytes() for ids in found]


class ChunkTable(dict):
    """chunk -> its ids as little-endian int32 bytes, for the chunks met last."""

    def __init__(self, path: str):
        super().__init__()
        self.segmenter, self.old = Segmenter(path), {}

    def __missing__(self, chunk: str) -> bytes:
        ids = self.old.get(chunk)
        if ids is None:
            ids = self.segmenter.segment([chunk])[0]
        if len(chunk) <= LONGEST_KEPT:
            if len(self) >= TABLE_ROWS:
                self.old = dict(self)
                self.clear()
            self[chunk] = ids
        return ids

    def ids(self, text: str) -> bytes:
        return b"".join(map(self.__getitem__, self.segmenter.chunks(text)))


class _Numbers(dict):
    """chunk -> its number in the block, in order of appearance."""

    def __missing__(self, chunk: str) -> int:
        self[chunk] = n = len(self)
        return n


def _segmenter(path: str) -> Segmenter:
    return per_worker(f"pieces {path}", lambda: Segmenter(path))


def _decoded(model, all_ids: list[int], at: list[int]) -> pa.Array:
    return pa.array([model.decode(all_ids[a:b]) if b > a else "" for a, b in zip(at, at[1:])], pa.string())


def _lists(sizes, values) -> pa.ListArray:
    import numpy as np

    return pa.ListArray.from_arrays(pa.array(np.concatenate([[0], np.cumsum(sizes)]).astype(np.int32)), pa.array(values, pa.int32()))


def blocks(docs: DataFrame, path: str, text_col: str, kept: list[str]) -> DataFrame:
    """Written once: a row a document (kept columns, block, chunk numbers), and a row a block (block, its chunks by number)."""
    ship(docs.sparkSession)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        import numpy as np
        from pyspark import TaskContext

        cut, kinds = _segmenter(path).chunks, None
        block, numbers, held = TaskContext.get().partitionId() << 32, _Numbers(), 0

        def row_of_block() -> pa.RecordBatch:
            return pa.RecordBatch.from_arrays([*[pa.nulls(1, k) for k in kinds], pa.array([block], pa.int64()), pa.nulls(1, pa.list_(pa.int32())), pa.array([list(numbers)], pa.list_(pa.string()))], names=names)

        for batch in batches:
            kinds = [batch.schema.field(c).type for c in kept]
            texts, at, codes, sizes = batch.column(batch.schema.get_field_index(text_col)).to_pylist(), 0, [], []

            def rows_of_texts(low: int, high: int) -> pa.RecordBatch:
                part = batch.slice(low, high - low)
                return pa.RecordBatch.from_arrays([*[part.column(c) for c in kept], pa.array(np.full(high - low, block)), _lists(sizes, np.concatenate([np.zeros(0, np.int32), *codes])), pa.nulls(high - low, pa.list_(pa.string()))], names=names)

            for i, text in enumerate(texts):
                found = cut(text or "")
                codes.append(np.fromiter(map(numbers.__getitem__, found), np.int32, len(found)))
                sizes.append(len(found))
                held += len(text or "")
                if held >= BLOCK_BYTES or len(numbers) >= BLOCK_CHUNKS:
                    yield rows_of_texts(at, i + 1)
                    yield row_of_block()
                    block, numbers, held = block + 1, _Numbers(), 0
                    at, codes, sizes = i + 1, [], []
            if at < len(texts):
                yield rows_of_texts(at, len(texts))
        if numbers:
            yield row_of_block()

    names = [*kept, _BLOCK, _CODES, _CHUNKS]
    schema = extended(T.StructType([T.StructField(f.name, f.dataType) for f in docs.select([f"`{c}`" for c in kept]).schema.fields]), f"{_BLOCK} long, {_CODES} array<int>, {_CHUNKS} array<string>")
    return written(docs.mapInArrow(run, schema), "blocks")


def segmented(split: DataFrame, path: str) -> DataFrame:
    """(block, number, ids) of the blocks' chunks: equal chunks lie next to each other and are segmented once."""
    rows = split.where(F.col(_CHUNKS).isNotNull()).select(_BLOCK, F.posexplode(_CHUNKS).alias(_AT, _CHUNKS))
    ship(split.sparkSession)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        table = _segmenter(path)
        last: dict[str, bytes] = {}
        for batch in batches:
            coded = batch.column(2).dictionary_encode()
            chunks = coded.dictionary.to_pylist()
            new = [c for c in chunks if c not in last]
            found = last | dict(zip(new, table.segment(new)))
            packed = pa.array([found[c] for c in chunks], pa.binary()).take(coded.indices)
            last = {chunks[-1]: found[chunks[-1]]} if chunks else last  # sorted: only the last one goes on in the next batch
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), packed], names=[_BLOCK, _AT, _PACKED])

    return rows.repartition(_CHUNKS).sortWithinPartitions(_CHUNKS).mapInArrow(run, f"{_BLOCK} long, {_AT} int, {_PACKED} binary")


def _by_worker(docs: DataFrame, path: str, text_col: str, ids_col: str, kept: list[str], decoded_col: str | None) -> DataFrame:
    names = [*kept, ids_col, *([decoded_col] if decoded_col else [])]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        import numpy as np

        table = per_worker(f"chunks {path}", lambda: ChunkTable(path))
        for batch in (whole.slice(at, 2048) for whole in batches for at in range(0, whole.num_rows, 2048)):
            packed = [table.ids(t or "") for t in batch.column(batch.schema.get_field_index(text_col)).to_pylist()]
            sizes, ids = [len(x) // 4 for x in packed], np.frombuffer(b"".join(packed), "<i4")
            columns = [*[batch.column(c) for c in kept], _lists(sizes, ids)]
            if decoded_col:
                columns.append(_decoded(table.segmenter.model, ids.tolist(), [0, *np.cumsum(sizes).tolist()]))
            yield pa.RecordBatch.from_arrays(columns, names=names)

    ship(docs.sparkSession)
    schema = extended(docs.select([f"`{c}`" for c in kept]).schema, f"`{ids_col}` array<int>" + f", `{decoded_col}` string" * bool(decoded_col))
    return docs.mapInArrow(run, schema)


def _by_corpus(docs: DataFrame, path: str, text_col: str, ids_col: str, kept: list[str], decoded_col: str | None) -> DataFrame:
    split = blocks(docs, path, text_col, kept)
    texts = split.where(F.col(_CHUNKS).isNull()).drop(_CHUNKS)
    names = [*kept, ids_col, *([decoded_col] if decoded_col else [])]

    def joined(key: tuple, left: pa.Table, right: pa.Table) -> pa.Table:
        import numpy as np

        order = pa.array(np.argsort(right.column(_AT).to_numpy()))
        packed = right.column(_PACKED).combine_chunks().take(order)
        raw = b"".join(packed.to_pylist())
        sizes = np.fromiter((len(x) for x in packed.to_pylist()), np.int64, len(packed)) // 4
        flat, starts = np.frombuffer(raw, "<i4"), np.cumsum(sizes) - sizes
        codes = left.column(_CODES).combine_chunks()
        code = codes.flatten().to_numpy()
        n = sizes[code] if len(code) else np.zeros(0, np.int64)
        ends = np.cumsum(n)
        shift = starts[code] - (ends - n) if len(code) else n
        ids = flat[np.arange(ends[-1] if len(ends) else 0) + np.repeat(shift, n)]
        word_at = np.concatenate([[0], np.cumsum(codes.value_lengths().to_numpy())]).astype(np.int64)
        at = np.concatenate([[0], ends])[word_at]
        columns = [*[left.column(c) for c in kept], _lists(np.diff(at), ids)]
        if decoded_col:
            columns.append(_decoded(_segmenter(path).model, ids.tolist(), at.tolist()))
        return pa.Table.from_arrays(columns, names=names)

    ship(docs.sparkSession)
    schema = extended(T.StructType([f for f in texts.schema.fields if f.name in kept]), f"`{ids_col}` array<int>" + f", `{decoded_col}` string" * bool(decoded_col))
    return texts.groupBy(_BLOCK).cogroup(segmented(split, path).groupBy(_BLOCK)).applyInArrow(joined, schema)


def _coded(docs: DataFrame, model_path: str | None, text_col: str, ids_col: str, kept: list[str], table: str, decoded_col: str | None = None) -> DataFrame:
    """The kept columns with the ids, and the texts decoded from them where a column is named."""
    if table not in TABLES:
        raise ValueError(f"unknown table {table}; there are {TABLES}")
    run = _by_worker if table == "worker" else _by_corpus
    return run(docs, model_path or default_model(), text_col, ids_col, kept, decoded_col)


def encode(docs: DataFrame, model_path: str | None = None, text_col: str = "text", ids_col: str = "ids", table: str = "worker") -> DataFrame:
    """docs with `ids_col array<int>`: the library's ids of `text_col`, no begin or end ids.  Other columns stay."""
    kept = [c for c in docs.columns if c != ids_col]
    return _coded(docs.select([f"`{c}`" for c in kept]), model_path, text_col, ids_col, kept, table)


def decode(tokens: DataFrame, model_path: str | None = None, ids_col: str = "ids", text_col: str = "decoded") -> DataFrame:
    """tokens with `text_col`: the library's decode(ids).  Null ids decode to the empty text.  Other columns stay."""
    path = model_path or default_model()
    ship(tokens.sparkSession)

    def run(batches):
        model = _segmenter(path).model
        for whole in batches:
            for batch in (whole.slice(at, 2048) for at in range(0, whole.num_rows, 2048)):
                texts = pa.array([model.decode(ids) if ids else "" for ids in batch.column(ids_col).to_pylist()], pa.string())
                kept = [(n, batch.column(n)) for n in batch.schema.names if n != text_col]
                yield pa.RecordBatch.from_arrays([c for _, c in kept] + [texts], names=[n for n, _ in kept] + [text_col])

    kept = [f for f in tokens.schema.fields if f.name != text_col]
    rows = tokens.select([f"`{f.name}`" for f in kept])
    return rows.mapInArrow(run, extended(rows.schema, f"{text_col} string"))


def round_trip(docs: DataFrame, model_path: str | None = None, table: str = "worker") -> DataFrame:
    """(doc_id, ids, decoded)."""
    return _coded(plain(docs, "doc_id", "text"), model_path, "text", "ids", ["doc_id"], table, "decoded")


def op1_sentencepiece(spark: SparkSession, sf_dir: str) -> DataFrame:
    return round_trip(documents(spark, sf_dir)).select(
        "doc_id",
        F.size("ids").cast("long").alias("n_tokens"),
        F.sha2(F.concat_ws(",", F.col("ids").cast("array<string>")), 256).alias("ids_sha256"),
        F.sha2("decoded", 256).alias("decoded_sha256"),
    )


QUERIES = {"op1_sentencepiece": op1_sentencepiece}
