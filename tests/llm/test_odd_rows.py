"""Every operator and stage on nulls, empty and very long texts, ties, repeated rows, empty tables, and clashing names."""

import random

import pytest
from pyspark.sql import functions as F

import corpus_pipeline
from stcorr.llm import byte_bpe, decontamination, language_id, near_duplicates, quality_model, quality_rules, secrets, sharding, substring_dedup, token_counts
from stcorr.llm.common import shared_dir, stored

_RNG = random.Random(11)
_LONG = " ".join("".join(_RNG.choices("abcdefghij", k=_RNG.randrange(1, 9))) for _ in range(60_000))
ROWS = [
    (1, None, None), (2, "", "en"), (3, " \n\t\x0b ", "en"), (None, "a row without an id", None), (None, None, None), (4, "tie one two three four five six", "en"), (5, "tie one two three four five six", "de"),
    (5, "tie one two three four five six", "de"), (6, _LONG, "en"), (7, _LONG + " password = Xk9vQ2pLmZ77aa", "en"), (8, "é ü 中文 ﬁ " * 30_000, "en"), (9, "y" * 200_000, None), (-3, "\x00 odd � text", "zz"),
]
#: Names that the operators give to their own results, as columns that are there already.
CLASH = "lang_pred score spans kind key ord sha cls rep root check row n_bytes n_tokens shard slot size seed doc item component_id kept held_out _leaks _digest _salt".split()


@pytest.fixture(scope="module")
def odd(spark):
    schema = "doc_id long, text string, lang string, " + ", ".join(f"`{c}` string" for c in CLASH)
    return stored(spark.createDataFrame([(*r, *CLASH) for r in ROWS], schema))


@pytest.fixture(scope="module")
def bench(spark):
    return spark.createDataFrame([(1, "one two three four five six"), (2, None), (None, "")], "item_id long, text string")


@pytest.fixture(scope="module")
def labels(spark):
    return spark.createDataFrame([(4, 1, 0), (6, 0, 0), (None, 1, None), (8, None, 1)], "doc_id long, quality int, toxic int")


def _operators(docs, bench, labels):
    yield "secrets", secrets.scan_secrets(docs)
    yield "shards", sharding.shard_records(docs, [1.0, 2.0, 3.0])
    yield "language", language_id.identify(docs, language_id.learn(docs, F.lit(True)))
    yield "tokens", token_counts.token_counts(docs)
    yield "bytes", byte_bpe.encode_documents(docs)
    yield "quality", quality_model.score(docs, quality_model.fit(docs, labels, F.lit(True)))
    yield "near", near_duplicates.near_duplicates(docs)
    yield "leaks", decontamination.leaks(docs, bench)
    yield "leaks by joins", decontamination.leaks(docs, bench, local_bytes=0)
    yield "repeats", substring_dedup.remove_repeats(docs)
    yield "rules", quality_rules.quality_rules(docs, quality_rules.references(docs))


def test_every_operator_gives_a_row_for_a_row(odd, bench, labels):
    for name, out in _operators(odd, bench, labels):
        got = out.select("doc_id").collect()
        assert sorted(str(r["doc_id"]) for r in got) == sorted(str(r[0]) for r in ROWS), name


def test_every_operator_on_an_empty_table(odd, bench, labels):
    for name, out in _operators(odd.limit(0), bench.limit(0), labels.limit(0)):
        assert out.count() == 0, name


def test_long_and_tied_rows(odd):
    """What the long, equal and empty rows must give."""
    tokens = {r["doc_id"]: r for r in token_counts.token_counts(odd).collect()}
    assert tokens[6]["n_tokens"] == len(token_counts.model(token_counts.MODEL).encode(_LONG)) and tokens[1]["n_tokens"] == 0
    near = {r["doc_id"]: r for r in near_duplicates.near_duplicates(odd).collect() if r["doc_id"] is not None}
    assert near[7]["component_id"] == 6 and near[5]["component_id"] == 4 and near[2]["kept"] and near[1]["n_shingles"] == 0
    cut = {r["doc_id"]: r for r in substring_dedup.remove_repeats(odd).collect()}
    assert cut[7]["n_removed"] == len(_LONG) and cut[9]["n_removed"] == 0 and cut[6]["n_removed"] == 0
    found = {r["doc_id"]: [x["kind"] for x in r["spans"]] for r in secrets.scan_secrets(odd).collect()}
    assert "assign" in found[7] and "guess" in found[7] and found[1] == found[2] == []


def test_every_stage_keeps_the_columns(spark, odd, sf):
    df = odd
    for name, stage in corpus_pipeline.STAGES[:-1]:
        df = stored(stage(spark, df, sf))
        assert df.columns == odd.columns, name
        assert df.where("score != 'score' or _leaks != '_leaks' or lang_pred != 'lang_pred'").count() == 0, name
    left = {r["doc_id"] for r in df.select("doc_id").collect()}
    # 1 to 3 have no letters, 5 and 7 are copies, 6 and 9 resemble no language
    assert 4 in left and not {1, 2, 3, 5, 7} & left


def test_corpus_without_labels(spark, odd, sf):
    """Without a labelled language there is nothing to tell a foreign text by: all rows stay."""
    bare = odd.withColumn("lang", F.lit(None).cast("string"))
    assert corpus_pipeline.STAGES[0][1](spark, bare, sf).count() == len(ROWS)


def test_folder_must_be_shared(spark, monkeypatch):
    """On a cluster a session without a shared folder is an error."""

    class Context:
        master = "spark://host:7077"

        class _jsc:
            @staticmethod
            def sc():
                return spark.sparkContext._jsc.sc()

    class Session:
        sparkContext = Context

        class conf:
            get = staticmethod(lambda *a: None)

    if spark.sparkContext._jsc.sc().getCheckpointDir().isDefined():
        pytest.skip("the session has a folder of its own")
    with pytest.raises(RuntimeError):
        shared_dir(Session)
