import random

import pyarrow.parquet as pq
from pyspark.sql import functions as F

import corpus_pipeline
from windowcount.llm import best_fit_packing, secret_scan

COLUMNS = ["doc_id", "text", "lang", "source", "n_chars"]


def test_stages_and_their_columns(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    assert [n for n, _ in corpus_pipeline.STAGES] == ["language ID", "line dedup", "SimHash near-dedup", "secret scans", "best-fit packing"]
    counts = [docs.count()]
    for name, stage in corpus_pipeline.STAGES[:-1]:
        docs = stage(spark, docs, sf)
        assert docs.columns == COLUMNS, name
        assert docs.where("n_chars <> length(text)").count() == 0
        counts.append(docs.count())
    assert counts == sorted(counts, reverse=True) and counts[-1] >= 0.8 * counts[0]
    model = secret_scan.grammar()
    assert not any(secret_scan.all_spans(r.text or "", model) for r in docs.collect())


def test_run_equals_the_stages_one_by_one(spark, sf):
    """Pieces of the whole run against packing what the stages keep, piece by piece."""
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    for _, stage in corpus_pipeline.STAGES[:-1]:
        docs = stage(spark, docs, sf)
    want = best_fit_packing.pieces(docs).select("doc_id", "piece", "ids_crc32").collect()
    got = corpus_pipeline.run(spark, sf).select("doc_id", "piece", "ids_crc32").collect()
    assert sorted(map(tuple, got)) == sorted(map(tuple, want))


def test_one_of_each_group_of_near_copies_stays(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet").limit(50)
    copies = docs.withColumn("doc_id", F.col("doc_id") + 1000).unionByName(docs)
    left = corpus_pipeline.drop_near_duplicates(spark, copies, sf)
    assert {r.doc_id for r in left.collect()} <= {d["doc_id"] for d in pq.read_table(f"{sf}/documents.parquet").to_pylist()}


def test_one_row_of_each_group_stays_whatever_its_ids(spark, sf):
    """Null ids, ids in several groups, and repeated rows."""
    rnd = random.Random(4)
    a, b, c, d, e = (" ".join(f"w{rnd.randrange(10**6)}" for _ in range(60)) for _ in range(5))
    rows = [(None, a), (None, a), (5, a), (None, b), (5, c), (3, c), (9, d), (9, d), (9, d), (None, e), (None, e), (3, None), (None, None)]
    docs = spark.createDataFrame(rows, "doc_id long, text string").selectExpr("doc_id", "text", "'en' AS lang", "'s' AS source", "length(text) AS n_chars").repartition(4)
    left = corpus_pipeline.drop_near_duplicates(spark, docs, sf).collect()
    assert sorted((r.doc_id or 0, r.text or "") for r in left) == sorted([(5, a), (0, b), (3, c), (9, d), (0, e), (3, "")])


def test_odd_rows_and_empty_table(spark, sf, odd, empty):
    rows = odd.select(*COLUMNS, "fp", "length", "runs")
    for docs, n in ((rows, 11), (rows.where("false"), 0)):
        for name, stage in corpus_pipeline.STAGES[:-1]:
            docs = stage(spark, docs, sf)
            assert docs.columns == rows.columns, name
        packed = corpus_pipeline.pack_sequences(spark, docs, sf)
        assert (packed.count() > 0) == (n > 0)


def test_queries_are_registered(spark):
    import __spark_entry__ as entry

    names = entry.queries()
    assert {n.split("_")[0] for n in names if n.startswith("op")} == {f"op{i}" for i in range(1, 11)} and "pipeline" in names
