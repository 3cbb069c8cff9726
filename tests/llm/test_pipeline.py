"""The pipeline keeps its promises stage by stage on the smallest tables and on odd rows."""

import numpy as np
from pyspark.sql import functions as F

import corpus_pipeline
from stcorr.llm import byte_bpe, decontamination, near_duplicates, secrets
from stcorr.llm.common import stored


def test_run(spark, sf):
    out = corpus_pipeline.run(spark, sf)
    rows = out.collect()
    docs = {r["doc_id"]: r["text"] for r in spark.read.parquet(f"{sf}/documents.parquet").collect()}
    kept = {r["doc_id"] for r in near_duplicates.near_duplicates(spark.read.parquet(f"{sf}/documents.parquet")).where("kept").collect()}
    leaked = {r["doc_id"] for r in decontamination.leaks(spark.read.parquet(f"{sf}/documents.parquet"), spark.read.parquet(f"{sf}/benchmark.parquet")).where("contaminated").collect()}
    assert rows and {r["doc_id"] for r in rows} <= kept - leaked and len(rows) >= 0.9 * len(kept - leaked)
    for r in rows:
        assert byte_bpe.decode_ids(bytes(r["ids"])).decode() == secrets.redact(docs[r["doc_id"]]) and r["n_tokens"] == len(np.frombuffer(r["ids"], "<u4"))


def test_stages_on_odd_rows(spark, sf):
    docs = spark.createDataFrame([(1, None, "en", "s", 0, 1), (2, "", None, None, 0, 1), (None, "some words here", "en", "s", 15, 1), (3, "the cat and the dog " * 40, "en", "s", 800, 1), (3, "the cat and the dog " * 40, "en", "s", 800, 1)], "doc_id long, text string, lang string, source string, n_chars long, score int")
    for start in (docs, docs.limit(0)):
        df = start
        for _, stage in corpus_pipeline.STAGES[:-1]:
            df = stored(stage(spark, df, sf))
            assert df.columns == docs.columns
        out = corpus_pipeline.STAGES[-1][1](spark, df, sf)
        assert out.where(F.col("doc_id") == 3).count() == min(1, start.count())
