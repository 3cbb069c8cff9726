"""Min-hash filter: signatures, candidates that share a minimum, estimated containment, exact validation of candidates."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from stcorr.baselines.sketch import sketch_pipeline
from stcorr.metrics import confusion
from stcorr.operators import correlate as C
from stcorr.operators.discover import discover_index
from stcorr.sources.store import checkpointed, kept, sized


def signatures(keys: DataFrame, k: int = 16) -> DataFrame:
    """Least md5 of every table's units under k salts; one aggregate with partial minima."""
    return keys.groupBy("ds").agg(F.count("*").alias("n_keys"), *[F.min(F.md5(F.concat("unit", F.lit(f"#{i}")))).alias(f"h{i}") for i in range(k)])


def candidates(keys: DataFrame, containment: float, k: int = 16) -> DataFrame:
    """Pairs that share a minimum, with estimated Jaccard, shared units and containment.

    Containment is the share of the query table's units. Tables are processed with the fewest keys first and each pair
    belongs to the earlier one, so the query of a pair is its smaller table.
    """
    sig = signatures(keys, k)
    rows = sig.select("ds", "n_keys", F.posexplode(F.array(*[f"h{i}" for i in range(k)])).alias("i", "h"))
    x, y = rows.select(F.col("ds").alias("ds_x"), F.col("n_keys").alias("kx"), "i", "h"), rows.select(F.col("ds").alias("ds_y"), F.col("n_keys").alias("ky"), "i", "h")
    j = x.join(y, ["i", "h"]).where("ds_x < ds_y").groupBy("ds_x", "ds_y", "kx", "ky").agg((F.count("*") / F.lit(float(k))).alias("jaccard"))
    est = F.col("jaccard") * (F.col("kx") + F.col("ky")) / (1 + F.col("jaccard"))
    j = j.withColumn("est_overlap", est).withColumn("containment", F.least(F.lit(1.0), F.col("est_overlap") / F.least("kx", "ky")))
    return j.where(F.col("containment") >= containment)


def exact_overlaps(keys: DataFrame, pairs: DataFrame) -> DataFrame:
    """(ds_x, ds_y, overlap) of the given pairs (with kx and ky) alone: the smaller table's units are looked up in the larger."""
    pairs = sized(pairs.select("ds_x", "ds_y", (F.col("kx") <= F.col("ky")).alias("x_is_small")))
    own = pairs.select("ds_x", "ds_y", F.when(F.col("x_is_small"), F.col("ds_x")).otherwise(F.col("ds_y")).alias("ds"), F.when(F.col("x_is_small"), F.col("ds_y")).otherwise(F.col("ds_x")).alias("other"))
    asked = keys.join(own, "ds").select("unit", "ds_x", "ds_y", F.col("other").alias("ds"))
    return asked.join(keys, ["unit", "ds"]).groupBy("ds_x", "ds_y").agg(F.count("*").alias("overlap"))


def validated(keys: DataFrame, containment: float, overlap: int, k: int = 16) -> DataFrame:
    """Candidates whose exact overlap suffices: precision is 1, what the filter lost stays lost. No other pair is joined."""
    return exact_overlaps(keys, candidates(keys, containment, k)).where(F.col("overlap") >= overlap)


def minhash_sketch_pipeline(cells: DataFrame, keys: DataFrame, containment: float, overlap: int, k_sketch: int) -> DataFrame:
    return sketch_pipeline(cells, validated(keys, containment, overlap), k_sketch)



def filter_quality(cells: DataFrame, keys: DataFrame, containments: tuple[float, ...], overlap: int) -> DataFrame:
    """jc, tp, fp and fn: significant pairs after the filter at each containment against those of all joinable pairs.

    Each family is correlated and adjusted by itself. A filtered family has fewer tests and so milder adjusted values:
    pairs that are significant only there are its false positives.
    """

    cells, keys = kept(cells), kept(keys)

    def significant(pairs: DataFrame) -> DataFrame:
        return C.adjust(C.correlate_all(cells, pairs)).where("significant").select(*C.PAIR)

    likely = checkpointed(candidates(keys, min(containments)))
    sound = checkpointed(exact_overlaps(keys, likely).where(F.col("overlap") >= overlap))
    true = checkpointed(significant(discover_index(keys, overlap)))
    out = None
    for jc in containments:
        kept_pairs = sound.join(likely.where(F.col("containment") >= jc).select("ds_x", "ds_y"), ["ds_x", "ds_y"], "left_semi")
        found = checkpointed(significant(kept_pairs))
        c = confusion(found, true, list(C.PAIR)).select(F.lit(jc).alias("jc"), "tp", "fp", "fn")
        out = c if out is None else out.unionByName(c)
    return out
