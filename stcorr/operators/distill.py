"""From correlations to a few variable clusters: signals, coverage, threshold search, cluster reports."""

from __future__ import annotations

import itertools

import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from stcorr.model import SIGNALS, DatasetSpec, Signal
from stcorr.operators.graph import LOCAL_EDGES, build_graph, louvain, louvain_frame, modularity
from stcorr.sources.store import checkpointed, kept, sized, small


def query(corrs: DataFrame, r_min: float | None = None, n_min: int | None = None, p_max: float | None = None, miss_max: float | None = None, zero_max: float | None = None, table: str | None = None, variable: str | None = None) -> DataFrame:
    """Correlations that meet all given limits; plain filters, which a stored table pushes to its files."""
    conds: list[Column] = []
    if r_min is not None:
        conds.append(F.abs("r_drop") >= r_min)
    for limit, cond in ((n_min, F.col("n") >= (n_min or 0)), (p_max, F.col("p") <= (p_max or 0.0)), (miss_max, F.col("miss_max") <= (miss_max or 0.0)), (zero_max, F.col("zero_max") <= (zero_max or 0.0))):
        if limit is not None:
            conds.append(cond)
    if table is not None:
        conds.append((F.col("ds_x") == table) | (F.col("ds_y") == table))
    if variable is not None:
        conds.append((F.col("var_x") == variable) | (F.col("var_y") == variable))
    for c in conds:
        corrs = corrs.where(c)
    return corrs


def prune_trivial(adjusted: DataFrame, specs: list[DatasetSpec]) -> DataFrame:
    """Leaves out insignificant pairs, artefacts of many comparisons, and pairs of slices of one base table.

    ``specs`` tell which base a logical table is a slice of; a table without a spec is a base of its own.
    """
    spark = adjusted.sparkSession
    base = small(spark.createDataFrame([(s.name, s.base) for s in specs], "ds string, base string"), len(specs))
    side = lambda s: base.select(F.col("ds").alias(f"ds_{s}"), F.col("base").alias(f"_base_{s}"))
    both = adjusted.where("significant").join(side("x"), "ds_x", "left").join(side("y"), "ds_y", "left")
    own = lambda s: F.coalesce(f"_base_{s}", F.concat(F.lit("\0"), f"ds_{s}"))
    return both.where(own("x") != own("y")).select(*adjusted.columns)


def signed(corrs: DataFrame, signals: list[Signal]) -> DataFrame:
    """Every signal turned so that larger is better, as columns g_<name>."""
    return corrs.select("*", *[((F.expr(s.expression) if s.expression else F.col(s.name)).cast("double") * s.direction).alias(f"g_{s.name}") for s in signals])


def candidate_thresholds(corrs: DataFrame, signals: list[Signal]) -> dict[str, list[float]]:
    """From the least to the largest value of each turned signal in equal steps; one aggregate."""
    t = signed(corrs, signals)
    row = t.agg(*[f(f"g_{s.name}").alias(f"{k}_{s.name}") for s in signals for k, f in (("lo", F.min), ("hi", F.max))]).first()
    out = {}
    for s in signals:
        lo, hi = row[f"lo_{s.name}"], row[f"hi_{s.name}"]
        out[s.name] = [] if lo is None else [lo] if lo == hi else [lo + (hi - lo) * i / s.steps for i in range(s.steps + 1)]
    return out


def tables_of(corrs: DataFrame) -> DataFrame:
    return corrs.select(F.explode(F.array("ds_x", "ds_y")).alias("ds")).distinct()


def coverage(kept: DataFrame, all_: DataFrame) -> DataFrame:
    """Share of the tables of a collection that kept correlations touch."""
    a, b = tables_of(kept).agg(F.count("*").alias("kept")), tables_of(all_).agg(F.count("*").alias("all"))
    return a.crossJoin(b).select("kept", "all", F.try_divide(F.col("kept"), F.col("all")).alias("coverage"))


def level_vectors(corrs: DataFrame, signals: list[Signal], grid: dict[str, list[float]]) -> DataFrame:
    """Each correlation with the highest level it passes on every signal, as an array in the order of ``signals``."""
    levels = []
    for s in signals:
        steps = F.array(*[F.lit(float(x)) for x in grid[s.name]])
        value = F.col(f"g_{s.name}")
        levels.append(F.size(F.filter(steps, lambda x: value >= x - 1e-12)) - 1)  # noqa: B023 - used at once
    return signed(corrs, signals).withColumn("levels", F.array(*levels))


def valid_thresholds(vectors: DataFrame, signals: list[Signal], grid: dict[str, list[float]], sigma: float) -> dict[str, list[int]]:
    """Levels whose kept tables, on that signal alone, are at least ``sigma`` of all; from one maximum per table."""
    per = vectors.select(F.explode(F.array("ds_x", "ds_y")).alias("ds"), "levels").groupBy("ds").agg(*[F.max(F.col("levels")[i]).alias(s.name) for i, s in enumerate(signals)])
    total = per.count()
    row = per.agg(*[F.count_if(F.col(s.name) >= l).alias(f"{s.name}_{l}") for s in signals for l in range(len(grid[s.name]))]).first()
    return {s.name: [l for l in range(len(grid[s.name])) if total and row[f"{s.name}_{l}"] >= sigma * total] for s in signals}


#: Combinations of levels that one 64-bit number holds.
MASK_BITS = 62


def threshold_combos(vectors: DataFrame, signals: list[Signal], valid: dict[str, list[int]], sigma: float) -> list[tuple[int, ...]]:
    """Combinations that keep ``sigma`` of the tables, looser ones first; whatever is stricter than a failing one fails too.

    A level vector becomes the bits of the combinations that it passes, a table the union of its vectors' bits: one
    aggregate by table, however many combinations there are. The driver gets the distinct level vectors and a count
    per combination, whose numbers are bounded by the levels.
    """
    combos = sorted(itertools.product(*[valid[s.name] for s in signals]), key=lambda c: (sum(c), c))
    if not combos:
        return []
    spark = vectors.sparkSession
    seen = [tuple(r["levels"]) for r in vectors.select("levels").distinct().collect()]
    words = -(-len(combos) // MASK_BITS)
    rows = []
    for v in seen:
        bits = [0] * words
        for k, c in enumerate(combos):
            if all(x >= y for x, y in zip(v, c, strict=True)):
                bits[k // MASK_BITS] |= 1 << (k % MASK_BITS)
        rows.append((list(v), *bits))
    names = [f"m{k}" for k in range(words)]
    masks = small(spark.createDataFrame(rows, "levels array<int>, " + ", ".join(f"{n} long" for n in names)), len(rows), 64 + 8 * words)
    tables = vectors.select("levels", F.explode(F.array("ds_x", "ds_y")).alias("ds")).distinct().join(masks, "levels")
    tables = checkpointed(tables.groupBy("ds").agg(*[F.bit_or(n).alias(n) for n in names]))
    total = tables.count()
    bit = F.explode(F.filter(F.sequence(F.lit(0), F.lit(MASK_BITS - 1)), lambda b: F.call_function("shiftright", F.col("m"), b).bitwiseAND(F.lit(1)) == 1)).alias("b")
    held = tables.select(F.posexplode(F.array(*names)).alias("word", "m")).select("word", bit).groupBy("word", "b").agg(F.count("*").alias("n")).collect()
    count = {r["word"] * MASK_BITS + r["b"]: r["n"] for r in held}
    return [c for k, c in enumerate(combos) if total and count.get(k, 0) >= sigma * total]


def select_thresholds(corrs: DataFrame, signals: list[Signal] | None = None, sigma: float = 0.6, resolution: float = 1.0) -> DataFrame:
    """Every surviving combination with its edges, communities and modularity, best first (of equals the looser one).

    Combinations that keep the same level vectors share one run. A combination of up to ``LOCAL_EDGES`` edges is a
    group of its own in a grouped map; a larger one runs the same sweeps over DataFrames.
    """
    signals = signals or [SIGNALS["abs_r"], SIGNALS["n"], SIGNALS["p"]]
    corrs = kept(corrs)
    grid = candidate_thresholds(corrs, signals)
    vectors = level_vectors(corrs, signals, grid)
    combos = threshold_combos(vectors, signals, valid_thresholds(vectors, signals, grid, sigma), sigma)
    spark = corrs.sparkSession
    distinct = [tuple(r["levels"]) for r in vectors.select("levels").distinct().collect()]
    seen: dict[frozenset, tuple[int, ...]] = {}
    for c in combos:  # looser first
        seen.setdefault(frozenset(v for v in distinct if all(x >= y for x, y in zip(v, c, strict=True))), c)
    rows = [(i, list(c), [float(grid[s.name][l]) * s.direction for s, l in zip(signals, c, strict=True)]) for i, c in enumerate(seen.values())]
    table = small(spark.createDataFrame(rows, "combo_id int, combo array<int>, tau array<double>"), len(rows), 256)
    edges = vectors.join(table, F.forall(F.arrays_zip("levels", "combo"), lambda z: z["levels"] >= z["combo"]))
    g = checkpointed(edges.select("combo_id", F.concat_ws(".", "ds_x", "var_x").alias("src"), F.concat_ws(".", "ds_y", "var_y").alias("dst")).distinct().withColumn("w", F.lit(1.0)))
    size = {r["combo_id"]: r["count"] for r in g.groupBy("combo_id").count().collect()}
    large = sorted(i for i, n in size.items() if n > LOCAL_EDGES)

    def work(frame: pd.DataFrame) -> pd.DataFrame:
        lab = louvain_frame(frame["src"].to_numpy(), frame["dst"].to_numpy(), frame["w"].to_numpy(), resolution)
        m = len(frame)
        k = pd.concat([frame["src"], frame["dst"]]).map(lab).value_counts()
        inner = (frame["src"].map(lab) == frame["dst"].map(lab)).sum()
        return pd.DataFrame({"combo_id": [int(frame["combo_id"].iloc[0])], "n_edges": [m], "n_nodes": [len(lab)], "n_communities": [len(set(lab.values()))], "q": [inner / m - float(((k / (2 * m)) ** 2).sum())]})

    schema = "combo_id int, n_edges long, n_nodes long, n_communities long, q double"
    scored = g.where(~F.col("combo_id").isin(large)).groupBy("combo_id").applyInPandas(work, schema)
    if large:
        more = []
        for i in large:
            own = g.where(F.col("combo_id") == i).select("src", "dst", "w")
            lab = checkpointed(louvain(own, "distributed", resolution))
            nodes, found = lab.agg(F.count("*"), F.countDistinct("community")).first()
            more.append((i, size[i], nodes, found, modularity(own, lab).first()["q"]))
        scored = scored.unionByName(spark.createDataFrame(more, schema))
    return scored.join(table, "combo_id").select("combo_id", "tau", "n_edges", "n_nodes", "n_communities", "q").orderBy(F.desc(F.round("q", 9)), "combo_id")


def distill(corrs: DataFrame, signals: list[Signal] | None = None, sigma: float = 0.6) -> DataFrame:
    """(node, community) of the graph under the best thresholds."""
    signals = signals or [SIGNALS["abs_r"], SIGNALS["n"], SIGNALS["p"]]
    corrs = kept(corrs)
    best = select_thresholds(corrs, signals, sigma).first()
    chosen = signed(corrs, signals)
    if best is not None:
        for s, t in zip(signals, best["tau"], strict=True):
            chosen = chosen.where(F.col(f"g_{s.name}") >= t * s.direction - 1e-12)
    return louvain(build_graph(chosen))


def cluster_summary(corrs: DataFrame, labels: DataFrame) -> DataFrame:
    """Tables, variables and correlations inside each cluster, and its share of all correlations."""
    lab = lambda s: labels.select(F.col("node").alias(f"_{s}"), F.col("community").alias(f"c_{s}"))
    e = corrs.withColumn("_x", F.concat_ws(".", "ds_x", "var_x")).withColumn("_y", F.concat_ws(".", "ds_y", "var_y")).join(lab("x"), "_x").join(lab("y"), "_y")
    inner = e.where("c_x = c_y").groupBy(F.col("c_x").alias("community")).agg(F.count("*").alias("n_corrs"))
    nodes = labels.groupBy("community").agg(F.count("*").alias("n_vars"), F.countDistinct(F.split("node", r"\.")[0]).alias("n_tables"))
    total = corrs.agg(F.count("*").alias("all"))
    return nodes.join(inner, "community", "left").crossJoin(F.broadcast(total)).select("community", "n_vars", "n_tables", F.coalesce("n_corrs", F.lit(0)).alias("n_corrs"), F.round(F.coalesce("n_corrs", F.lit(0)) / F.col("all"), 6).alias("share"))


def cluster_correlations(corrs: DataFrame, labels: DataFrame, community: int) -> DataFrame:
    own = labels.where(F.col("community") == community)
    return corrs.join(own.select(F.col("node").alias("_x")), F.concat_ws(".", "ds_x", "var_x") == F.col("_x"), "left_semi").join(own.select(F.col("node").alias("_y")), F.concat_ws(".", "ds_y", "var_y") == F.col("_y"), "left_semi")


def unionable(variables: DataFrame, least: float = 1.0) -> DataFrame:
    """Pairs of tables whose sets of variables are alike (Jaccard), a hint that they are parts of one.

    Only tables that share a variable are paired; a pair's shared variables are counted, not its sets compared.
    """
    size = sized(variables.groupBy("ds").agg(F.count("*").alias("n")))
    x, y = variables.select(F.col("ds").alias("ds_x"), "var"), variables.select(F.col("ds").alias("ds_y"), "var")
    both = x.join(y, "var").where("ds_x < ds_y").groupBy("ds_x", "ds_y").agg(F.count("*").alias("c"))
    side = lambda s: size.select(F.col("ds").alias(f"ds_{s}"), F.col("n").alias(f"n_{s}"))
    both = both.join(side("x"), "ds_x").join(side("y"), "ds_y")
    return both.select("ds_x", "ds_y", (F.col("c") / (F.col("n_x") + F.col("n_y") - F.col("c"))).alias("jaccard")).where(F.col("jaccard") >= least)


def versions(cells: DataFrame, joinable: DataFrame, least: float = 0.99) -> DataFrame:
    """Pairs of joinable tables that look like versions or copies of one table: share of matched cells with equal values.

    Cells of the same variable at the same unit are compared; ``equal`` is over those that both tables have, and
    ``shared`` is the share of the smaller table's units.
    """
    pairs = sized(joinable)
    some = cells.join(pairs.select(F.explode(F.array("ds_x", "ds_y")).alias("ds")).distinct(), "ds", "left_semi")
    x, y = (some.select("unit", F.col("ds").alias(f"ds_{s}"), "var", F.col("v").alias(s)) for s in "xy")
    both = x.join(y, ["unit", "var"]).where("ds_x < ds_y").join(pairs.select("ds_x", "ds_y", "overlap"), ["ds_x", "ds_y"])
    found = both.groupBy("ds_x", "ds_y").agg(F.avg(F.equal_null("x", "y").cast("int")).alias("equal"), F.first("overlap").alias("overlap"))
    units = sized(cells.select("ds", "unit").distinct().groupBy("ds").agg(F.count("*").alias("k")))
    side = lambda s: units.select(F.col("ds").alias(f"ds_{s}"), F.col("k").alias(f"k_{s}"))
    found = found.join(side("x"), "ds_x").join(side("y"), "ds_y").withColumn("shared", F.col("overlap") / F.least("k_x", "k_y"))
    return found.where(F.col("equal") >= least).select("ds_x", "ds_y", "equal", "shared")
