"""The registered queries of this subpackage: each applies one operator, with production parameters, to its whole table."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from stcorr.llm import byte_bpe, decontamination, language_id, near_duplicates, quality_model, quality_rules, secrets, sharding, substring_dedup, token_counts
from stcorr.llm.common import held_out, table

SHARDS = 24


def op1_secret_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Spans of all secrets in ``documents`` and digests of them."""
    found = secrets.scan_secrets(table(spark, sf_dir, "documents"))
    of_kind = lambda k: F.filter("spans", lambda x: x["kind"] == k)
    joined = lambda spans: F.array_join(F.transform(spans, lambda x: F.concat_ws(":", x["kind"], x["start"], x["end"])), ",")
    base = F.filter("spans", lambda x: x["kind"] != "guess")
    return found.select(
        "doc_id", *[F.size(of_kind(k)).cast("long").alias(f"n_{k}") for k in secrets.KINDS], F.sha2(joined(base), 256).alias("base_sha256"), joined(F.col("spans")).alias("spans")
    )


def op2_rendezvous_sharding(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Shards 0 to 23 of equal weight for all ``documents``, by the law ``key``."""
    return sharding.shard_records(table(spark, sf_dir, "documents"), [1.0] * SHARDS)


def op3_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Predicted language of all ``documents``; prototypes from the four fifths that are not held out."""
    docs = table(spark, sf_dir, "documents")
    prototypes = language_id.learn(docs, ~held_out(5, 0))
    return language_id.identify(docs.select("doc_id", held_out(5, 0).alias("held_out"), "text"), prototypes).select("doc_id", "held_out", "lang_pred", "score")


def op4_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Tokens of all ``documents``."""
    return token_counts.token_counts(table(spark, sf_dir, "documents"))


def op5_byte_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Digests of the ids of all ``documents`` and of what they decode to."""
    coded = byte_bpe.encode_documents(table(spark, sf_dir, "documents"))
    return coded.select("doc_id", (F.octet_length("ids") / 4).cast("long").alias("n_tokens"), F.sha2("ids", 256).alias("ids_sha256"), F.sha2("decoded", 256).alias("decoded_sha256"))


def op6_quality_classifier(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Quality scores of all ``documents``; labels of the fourth that is held out are never read."""
    docs = table(spark, sf_dir, "documents")
    model = quality_model.fit(docs, table(spark, sf_dir, "labels"), ~held_out(4, 2))
    out = quality_model.score(docs, model)
    return out.select("doc_id", held_out(4, 2).alias("held_out"), "score", "predicted")


def op7_near_duplicates(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Components of near duplicates among all ``documents``."""
    return near_duplicates.near_duplicates(table(spark, sf_dir, "documents"))


def op8_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Items of ``benchmark`` that leaked into each of all ``documents``."""
    return decontamination.leaks(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))


def op9_repeated_passages(spark: SparkSession, sf_dir: str) -> DataFrame:
    """What repeated 50-byte strings leave of all ``documents``."""
    return substring_dedup.remove_repeats(table(spark, sf_dir, "documents"))


def op10_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Rule counts of all ``documents`` and whether they are kept."""
    docs = table(spark, sf_dir, "documents")
    return quality_rules.quality_rules(docs, quality_rules.references(docs))


QUERIES = {
    "op1_secret_scan": op1_secret_scan,
    "op2_rendezvous_sharding": op2_rendezvous_sharding,
    "op3_language_id": op3_language_id,
    "op4_token_counts": op4_token_counts,
    "op5_byte_bpe": op5_byte_bpe,
    "op6_quality_classifier": op6_quality_classifier,
    "op7_near_duplicates": op7_near_duplicates,
    "op8_decontamination": op8_decontamination,
    "op9_repeated_passages": op9_repeated_passages,
    "op10_quality_rules": op10_quality_rules,
}

_UPPER, _LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"

ORACLES: dict[str, str] = {
    "op7_near_duplicates": f"""
with recursive w as (select doc_id, regexp_extract_all(translate(coalesce(text, ''), '{_UPPER}', '{_LOWER}'), '[^\\x20\\x09-\\x0D]+') w from documents),
s as (select doc_id, list_distinct(case when len(w) = 0 then [] when len(w) < 5 then [array_to_string(w, ' ')] else list_transform(range(1, len(w) - 3), lambda i: array_to_string(w[i:i + 4], ' ')) end) s from w),
x as (select doc_id, len(s) n, unnest(s) g from s),
p as (select a.doc_id a, b.doc_id b, count(*) k, any_value(a.n) n, any_value(b.n) m from x a join x b using (g) where a.doc_id < b.doc_id group by a.doc_id, b.doc_id),
e as (select a, b from p where 100 * k >= 75 * (n + m - k) union select b, a from p where 100 * k >= 75 * (n + m - k)),
r(a, b) as (select doc_id, doc_id from s union select r.a, e.b from r join e on r.b = e.a),
c as (select a doc_id, min(b) component_id from r group by a)
select doc_id, len(s)::bigint n_shingles, component_id, doc_id = component_id kept from s join c using (doc_id)""",
    "op9_repeated_passages": """
with d as (select doc_id, hex(encode(coalesce(text, ''))) h from documents),
w as (select doc_id, i, substr(h, 2 * i + 1, 100) g from (select doc_id, h, unnest(range(0, length(h) // 2 - 49)) i from d where length(h) >= 100)),
f as (select g, min(doc_id) first from w group by g),
hit as (select doc_id, i from w join f using (g) where first < doc_id),
edge as (select doc_id, i, case when lag(i) over (partition by doc_id order by i) >= i - 50 then 0 else 1 end fresh from hit),
run as (select doc_id, k, min(i) a, max(i) + 50 b from (select doc_id, i, sum(fresh) over (partition by doc_id order by i rows unbounded preceding) k from edge) group by doc_id, k),
cut as (select doc_id, sum(b - a) n_removed, count(*) n_spans, list(struct_pack(a := a, b := b) order by a) spans from run group by doc_id),
kept as (select doc_id, h, coalesce(n_removed, 0) n_removed, coalesce(n_spans, 0) n_spans,
  array_to_string(list_transform(range(0, coalesce(len(spans), 0) + 1), lambda i: substr(h, case when i = 0 then 1 else 2 * spans[i].b + 1 end, case when i = coalesce(len(spans), 0) then length(h) else 2 * spans[i + 1].a end - case when i = 0 then 0 else 2 * spans[i].b end)), '') k from d left join cut using (doc_id))
select doc_id, (length(h) // 2)::bigint n_bytes, n_removed::bigint n_removed, n_spans::bigint n_spans, sha256(unhex(k)) kept_sha256 from kept""",
}
