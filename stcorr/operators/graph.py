"""Correlation graphs, modularity, communities (in one task or by sweeps over DataFrames), components."""

from __future__ import annotations

import zlib

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from stcorr.sources.store import checkpointed, discard

#: Edges up to which one task runs the sweeps; beyond, they run over DataFrames. The communities are the same.
LOCAL_EDGES = 2_000_000
#: Rounds that only an endless loop would need: an error, never an unfinished result.
MOST_ROUNDS = 1_000


def build_graph(corrs: DataFrame, weight: str | None = None) -> DataFrame:
    """(src, dst, w) with src < dst; a variable is a node, parallel edges keep the largest |r| (then least p)."""
    a, b = F.concat_ws(".", "ds_x", "var_x"), F.concat_ws(".", "ds_y", "var_y")
    e = corrs.select(F.least(a, b).alias("src"), F.greatest(a, b).alias("dst"), F.abs("r_drop").alias("abs_r"), "p").where("src != dst")
    best = e.groupBy("src", "dst").agg(F.max_by("abs_r", F.struct("abs_r", -F.col("p"))).alias("abs_r"))
    return best.select("src", "dst", (F.col("abs_r") if weight == "abs_r" else F.lit(1.0)).alias("w"))


def degrees(edges: DataFrame) -> DataFrame:
    return edges.select(F.explode(F.array("src", "dst")).alias("node"), "w").groupBy("node").agg(F.sum("w").alias("k"))


def modularity(edges: DataFrame, labels: DataFrame) -> DataFrame:
    """Q of a partition (node, community): share of weight inside, less what degrees alone would give."""
    lab = lambda s: labels.select(F.col("node").alias(s), F.col("community").alias(f"c_{s}"))
    both = edges.join(lab("src"), "src").join(lab("dst"), "dst")
    inside = both.where("c_src = c_dst").groupBy(F.col("c_src").alias("community")).agg(F.sum("w").alias("l"))
    total = edges.agg(F.sum("w").alias("m"))
    k = degrees(edges).join(labels, "node").groupBy("community").agg(F.sum("k").alias("k"))
    return k.join(inside, "community", "left").crossJoin(F.broadcast(total)).agg(F.sum(F.coalesce("l", F.lit(0.0)) / F.col("m") - F.pow(F.col("k") / (2 * F.col("m")), 2)).alias("q"))


def louvain_sequential(pairs: list[tuple[str, str, float]], resolution: float = 1.0) -> dict[str, int]:
    """The classical form, which moves one node after the other in name order: the yardstick for ``louvain`` in tests."""
    names = sorted({x for a, b, _ in pairs for x in (a, b)})
    at = {n: i for i, n in enumerate(names)}
    near: list[dict[int, float]] = [{} for _ in names]
    for a, b, w in pairs:
        i, j = at[a], at[b]
        near[i][j] = near[i].get(j, 0.0) + w
        near[j][i] = near[j].get(i, 0.0) + w
    loops = [0.0] * len(names)
    member = list(range(len(names)))
    m = sum(w for _, _, w in pairs)
    while m > 0:
        k = [sum(n.values()) + 2 * l for n, l in zip(near, loops, strict=True)]
        comm = list(range(len(near)))
        total = k[:]
        moved_ever = False
        while True:
            moved = False
            for v in range(len(near)):
                own = comm[v]
                total[own] -= k[v]
                links: dict[int, float] = {own: 0.0}
                for u, w in near[v].items():
                    links[comm[u]] = links.get(comm[u], 0.0) + w
                gain = {c: w / m - resolution * k[v] * total[c] / (2 * m * m) for c, w in links.items()}
                best = min(gain, key=lambda c: (-gain[c], c))
                if gain[best] <= gain[own] + 1e-12:
                    best = own
                total[best] += k[v]
                if best != own:
                    comm[v], moved = best, True
            moved_ever |= moved
            if not moved:
                break
        if not moved_ever:
            break
        new = {c: i for i, c in enumerate(sorted(set(comm)))}
        member = [new[comm[x]] for x in member]
        merged: list[dict[int, float]] = [{} for _ in new]
        inner = [0.0] * len(new)
        for v, n in enumerate(near):
            c = new[comm[v]]
            inner[c] += loops[v]
            for u, w in n.items():
                d = new[comm[u]]
                if c == d:
                    inner[c] += w / 2
                else:
                    merged[c][d] = merged[c].get(d, 0.0) + w
        near, loops = merged, inner
    return {n: member[i] for n, i in at.items()}


def takes_turn(name: str, sweep: int, halved: int) -> bool:
    """Whether a node that gains by moving does so in this sweep: one of 2 ** ``halved``, by a hash."""
    return zlib.crc32(f"{name}#{sweep}".encode()) % 2**halved == 0


def louvain_frame(src: np.ndarray, dst: np.ndarray, w: np.ndarray, resolution: float = 1.0) -> dict[str, str]:
    """The sweeps of ``louvain`` over arrays: for each node the name of its community, which is the name of a member."""
    names = np.array(sorted({*src.tolist(), *dst.tolist()}), object)
    at = {n: i for i, n in enumerate(names.tolist())}
    a, b = np.array([at[x] for x in src], np.int64), np.array([at[x] for x in dst], np.int64)
    w, m = np.asarray(w, float), float(np.sum(w))
    top = np.arange(len(names))  # of each node: its community, named by a node
    for _ in range(MOST_ROUNDS):
        loop = a == b
        k = np.bincount(a, w, len(names)) + np.bincount(b, w, len(names))
        nodes = np.unique(top)
        labels = np.arange(len(names))
        x, y = np.concatenate([a[~loop], b[~loop]]), np.concatenate([b[~loop], a[~loop]])
        v = np.concatenate([w[~loop], w[~loop]])

        def quality(lab: np.ndarray) -> float:
            total = np.bincount(lab[nodes], k[nodes], len(names))
            return float(w[lab[a] == lab[b]].sum() / m - resolution * ((total / (2 * m)) ** 2).sum())  # noqa: B023

        best = start = quality(labels)
        halved = 1
        for sweep in range(MOST_ROUNDS + 1):
            total = np.bincount(labels[nodes], k[nodes], len(names))
            pair, back = np.unique(x * len(names) + labels[y], return_inverse=True)
            link = np.bincount(back, v)
            node, comm = pair // len(names), pair % len(names)
            own = comm == labels[node]
            gain = link / m - resolution * k[node] * (total[comm] - np.where(own, k[node], 0)) / (2 * m * m)
            stay = -resolution * k * (total[labels] - k) / (2 * m * m)
            stay[node[own]] = gain[own]
            order = np.lexsort((comm, -gain, node))
            first = order[np.flatnonzero(np.concatenate([[True], node[order][1:] != node[order][:-1]]))] if len(order) else order
            more = gain[first] - stay[node[first]]
            first, more = first[more > 1e-12], more[more > 1e-12]
            if not len(first):
                break
            go = [i for i in first.tolist() if takes_turn(names[node[i]], sweep, halved)] or [first[np.argmax(more)]]
            moved = labels.copy()
            moved[node[go]] = comm[go]
            now = quality(moved)
            if now > best:
                labels, best, halved = moved, now, max(1, halved - 1)
            elif len(go) == 1:
                break  # a gain that is only rounding
            else:
                halved += 1
        else:
            raise RuntimeError(f"communities still move after {MOST_ROUNDS} sweeps")
        if best <= start + 1e-9:
            return dict(zip(names.tolist(), names[top].tolist(), strict=True))
        top = labels[top]
        low, high = np.minimum(labels[a], labels[b]), np.maximum(labels[a], labels[b])
        pair, back = np.unique(low * len(names) + high, return_inverse=True)
        a, b, w = pair // len(names), pair % len(names), np.bincount(back, w)
    raise RuntimeError(f"communities still merge after {MOST_ROUNDS} levels")


def louvain(edges: DataFrame, mode: str = "auto", resolution: float = 1.0) -> DataFrame:
    """(node, community) by repeated moves and contraction until modularity stops rising.

    In a sweep half of the nodes that gain by moving, chosen by a hash, go to the neighbouring community that gains
    most (of equals the one of the least name), all at once. A sweep that lowers modularity is taken back and the next
    one moves half as many, down to the one node that gains most, so a level ends only where no move gains. The rule
    is the same in one task (``local``) and over DataFrames (``distributed``), and so are the
    communities; ``auto`` takes one task up to ``LOCAL_EDGES`` edges. An empty graph has none.
    """
    if mode == "local" or mode == "auto" and edges.count() <= LOCAL_EDGES:

        def work(frame: pd.DataFrame) -> pd.DataFrame:
            found = louvain_frame(frame["src"].to_numpy(), frame["dst"].to_numpy(), frame["w"].to_numpy(), resolution)
            return pd.DataFrame(sorted(found.items()), columns=["node", "top"])

        found = edges.select("src", "dst", "w").withColumn("_one", F.lit(0)).groupBy("_one").applyInPandas(work, "node string, top string")
    else:
        found = _louvain_sweeps(edges, resolution)
    return found.select("node", F.xxhash64("top").alias("community"))


def _louvain_sweeps(edges: DataFrame, resolution: float) -> DataFrame:
    """(node, top) by the sweeps of ``louvain_frame`` as joins and aggregates; the driver sees modularity only."""
    edges = checkpointed(edges.select("src", "dst", "w"))
    m = edges.agg(F.sum("w")).first()[0] or 0.0
    members = checkpointed(edges.select(F.explode(F.array("src", "dst")).alias("node")).distinct().withColumn("top", F.col("node")))
    if not m:
        return members
    level = edges
    for _ in range(MOST_ROUNDS):
        ends = level.select("src", "w").union(level.select("dst", "w"))
        labels = checkpointed(ends.groupBy(F.col("src").alias("node")).agg(F.sum("w").alias("k")).select("node", F.col("node").alias("community"), "k"))
        both = level.where("src != dst")
        both = both.union(both.select("dst", "src", "w"))

        def quality(lab: DataFrame, level: DataFrame = level) -> float:
            side = lambda x: lab.select(F.col("node").alias(x), F.col("community").alias(f"c_{x}"))
            inner = level.join(side("src"), "src").join(side("dst"), "dst").where("c_src = c_dst").agg(F.sum("w")).first()[0] or 0.0
            spread = lab.groupBy("community").agg(F.sum("k").alias("k")).agg(F.sum(F.pow(F.col("k") / (2 * m), 2))).first()[0] or 0.0
            return inner / m - resolution * spread

        best = start = quality(labels)
        halved = 1
        for sweep in range(MOST_ROUNDS + 1):
            total = labels.groupBy("community").agg(F.sum("k").alias("tot"))
            link = both.join(labels.select(F.col("node").alias("dst"), "community"), "dst").groupBy(F.col("src").alias("node"), "community").agg(F.sum("w").alias("win"))
            own = labels.select("node", F.col("community").alias("own"), "k").join(total.select(F.col("community").alias("own"), F.col("tot").alias("own_tot")), "own")
            seen = link.join(own, "node").join(total, "community")
            rest = F.col("tot") - F.when(F.col("community") == F.col("own"), F.col("k")).otherwise(0.0)
            gain = F.col("win") / m - resolution * F.col("k") * rest / (2 * m * m)
            alone = -resolution * F.col("k") * (F.col("own_tot") - F.col("k")) / (2 * m * m)
            here = F.max(F.when(F.col("community") == F.col("own"), F.col("gain")))
            best_of = F.min(F.struct((-F.col("gain")).alias("less"), F.col("community").alias("to")))
            top = seen.withColumn("gain", gain).withColumn("alone", alone).groupBy("node").agg(best_of.alias("b"), F.coalesce(here, F.first("alone")).alias("stay"))
            wish = top.withColumn("more", -F.col("b.less") - F.col("stay")).where(F.col("more") > 1e-12).select("node", F.col("b.to").alias("to"), "more")
            wish = checkpointed(wish)
            turn = F.pmod(F.crc32(F.concat("node", F.lit(f"#{sweep}")).cast("binary")), F.lit(2**halved)) == 0
            count, turns = wish.agg(F.count("*"), F.count_if(turn)).first()
            if not count:
                discard(wish)
                break
            go = wish.where(turn) if turns else wish.orderBy(F.desc("more"), "node").limit(1)
            moved = checkpointed(labels.join(go.select("node", "to"), "node", "left").select("node", F.coalesce("to", "community").alias("community"), "k"))
            now = quality(moved)
            discard(wish, labels if now > best else moved)
            if now > best:
                labels, best, halved = moved, now, max(1, halved - 1)
            elif turns <= 1:
                break  # a gain that is only rounding
            else:
                halved += 1
        else:
            raise RuntimeError(f"communities still move after {MOST_ROUNDS} sweeps")
        if best <= start + 1e-9:
            return members
        older = members, level
        members = checkpointed(members.join(labels.select(F.col("node").alias("top"), "community"), "top").select("node", F.col("community").alias("top")))
        side = lambda x: labels.select(F.col("node").alias(x), F.col("community").alias(f"c_{x}"))  # noqa: E731, B023
        a, b = F.least("c_src", "c_dst"), F.greatest("c_src", "c_dst")
        level = checkpointed(level.join(side("src"), "src").join(side("dst"), "dst").groupBy(a.alias("src"), b.alias("dst")).agg(F.sum("w").alias("w")))
        discard(*older, labels)
    raise RuntimeError(f"communities still merge after {MOST_ROUNDS} levels")


def components(edges: DataFrame) -> DataFrame:
    """(node, component): least name reachable, by handing minima along edges and jumping to the label's own label.

    Runs until a round changes nothing; the number of rounds grows with the logarithm of the longest path.
    """
    both = checkpointed(edges.select("src", "dst").union(edges.select("dst", "src")).distinct())
    lab = checkpointed(both.groupBy(F.col("src").alias("node")).agg(F.least(F.min("dst"), F.first("src")).alias("component")))
    for _ in range(MOST_ROUNDS):
        near = both.join(lab.select(F.col("node").alias("dst"), "component"), "dst").groupBy(F.col("src").alias("node")).agg(F.min("component").alias("m"))
        step = lab.join(near, "node").select("node", F.least("component", "m").alias("c"))
        jump = step.join(lab.select(F.col("node").alias("c"), F.col("component").alias("cc")), "c", "left").select("node", F.coalesce("cc", "c").alias("component"))
        jump = checkpointed(jump)
        if jump.join(lab.withColumnRenamed("component", "old"), "node").where("component != old").isEmpty():
            discard(both, lab)
            return jump
        discard(lab)
        lab = jump
    raise RuntimeError(f"components still change after {MOST_ROUNDS} rounds")
