"""Benchmark decontamination by greedy string tiling over word hashes."""

from __future__ import annotations

import heapq

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from stcorr.llm.common import bounded
from stcorr.llm.textarrays import add_columns, flat, map_rows, slices, window_hashes, word_bounds, word_hashes

#: Words of a seed, and of the shortest tile. An item of fewer words is one seed as a whole.
SEED = 4
#: Share of an item's words that tiles must cover.
MIN_COVERAGE = 0.5
#: Largest benchmark (bytes of text) that every task gets as a whole.
LOCAL_BYTES = 32 << 20


def token_rows(column: pa.Array) -> list[np.ndarray]:
    """Word hashes of each text, words in lower case."""
    data, offs = flat(column)
    out: list[np.ndarray] = []
    for low, high in slices(offs):
        part, at = data[offs[low] : offs[high]], offs[low : high + 1] - offs[low]
        starts, ends, first = word_bounds(part, at)
        words = word_hashes(part, starts, ends, lower=True)
        out += [words[first[i] : first[i + 1]] for i in range(high - low)]
    return out


def tiles(doc: np.ndarray, item: np.ndarray, shortest: int = SEED) -> list[tuple[int, int, int]]:
    """Greedy string tiling: (place in doc, place in item, length), longest first, none overlapping in either text.

    Seeds are equal Karp-Rabin windows of ``shortest`` words. Seeds in a row on one diagonal are one match. The longest
    match is marked; a match that is marked in part goes back with what is left of it. Of equal lengths the one that
    comes first in the doc, then in the item, is taken.
    """
    if min(len(doc), len(item)) < shortest:
        return []
    d, t = window_hashes(doc, shortest), window_hashes(item, shortest)
    order = np.argsort(t, kind="stable")
    low, high = np.searchsorted(t[order], d, "left"), np.searchsorted(t[order], d, "right")
    times = high - low
    i = np.repeat(np.arange(len(d)), times)
    j = order[np.repeat(low - np.concatenate([[0], np.cumsum(times)[:-1]]), times) + np.arange(times.sum())]
    by = np.lexsort((i, i - j))
    i, j = i[by], j[by]
    head = np.flatnonzero(np.concatenate([[True], (i[1:] != i[:-1] + 1) | (j[1:] != j[:-1] + 1)])) if len(i) else np.zeros(0, int)
    size = np.diff(np.append(head, len(i))) + shortest - 1
    queue = [(-int(n), int(a), int(b)) for n, a, b in zip(size, i[head], j[head], strict=True)]
    heapq.heapify(queue)
    in_doc, in_item, out = np.zeros(len(doc), bool), np.zeros(len(item), bool), []
    while queue:
        n, a, b = heapq.heappop(queue)
        free = ~(in_doc[a : a - n] | in_item[b : b - n])
        if free.all():
            in_doc[a : a - n] = in_item[b : b - n] = True
            out.append((a, b, -n))
            continue
        edge = np.flatnonzero(np.diff(np.concatenate([[False], free, [False]]).astype(np.int8)))
        for x, y in zip(edge[::2].tolist(), edge[1::2].tolist(), strict=True):
            if y - x >= shortest:
                heapq.heappush(queue, (x - y, a + x, b + x))
    return out


def seed_length(item: np.ndarray, shortest: int = SEED) -> int:
    """Words of a seed of this item: a short item must stand in a text as a whole."""
    return min(shortest, len(item))


def coverage(doc: np.ndarray, item: np.ndarray, shortest: int = SEED) -> float:
    """Share of the item's words under tiles, 0 for an item without words."""
    if not len(item):
        return 0.0
    return sum(n for _, _, n in tiles(doc, item, seed_length(item, shortest))) / len(item)


def covered_words(places: np.ndarray, words: int, length: int) -> int:
    """Words of an item of ``words`` words that seeds of ``length`` words at ``places`` cover; no tiles cover more."""
    under = np.zeros(words, bool)
    for k in range(length):
        under[places + k] = True
    return int(under.sum())


class _Index:
    """Seeds of all items, sorted, by their length in words."""

    def __init__(self, ids: list, tokens: list[np.ndarray], shortest: int):
        self.ids, self.tokens = ids, tokens
        self.seeds: dict[int, tuple[np.ndarray, np.ndarray, np.ndarray]] = {}
        length = np.array([seed_length(t, shortest) for t in tokens], np.int64)
        for n in sorted(set(length.tolist()) - {0}):
            own = np.flatnonzero(length == n)
            rows = [window_hashes(tokens[k], n) for k in own]
            seeds = np.concatenate(rows)
            order = np.argsort(seeds, kind="stable")
            item = np.repeat(own, [len(r) for r in rows])
            place = np.concatenate([np.arange(len(r)) for r in rows])
            self.seeds[n] = seeds[order], item[order], place[order]

    def likely(self, doc: np.ndarray, least: float) -> list[int]:
        """Items whose words under seeds found in the doc reach the coverage; tiles can cover no others."""
        out = []
        for n, (seeds, item, place) in self.seeds.items():
            present = np.unique(window_hashes(doc, n))
            if not len(present):
                continue
            at = np.minimum(np.searchsorted(present, seeds), len(present) - 1)
            hit = present[at] == seeds
            items, places = item[hit], place[hit]
            order = np.argsort(items, kind="stable")
            head = np.flatnonzero(np.concatenate([[True], items[order][1:] != items[order][:-1]])) if len(items) else []
            for some in np.split(order, head[1:]) if len(items) else []:
                k = int(items[some[0]])
                if covered_words(places[some], len(self.tokens[k]), n) >= least * len(self.tokens[k]):
                    out.append(k)
        return sorted(out)

    def found(self, doc: np.ndarray, least: float, shortest: int) -> list[tuple[float, int]]:
        """(coverage, number) of every item that leaked into the doc."""
        shares = [(coverage(doc, self.tokens[k], shortest), k) for k in self.likely(doc, least)]
        return [(c, k) for c, k in shares if c >= least]


def _local_index(items: DataFrame, shortest: int, local_bytes: int) -> _Index | None:
    """All items, where their checked size lets every task have them."""
    size = items.agg(F.coalesce(F.sum(F.octet_length("text")), F.lit(0)), F.count("*")).first()
    if not bounded(1, int(size[0]) + 32 * int(size[1]), local_bytes):
        return None
    got = items.toArrow()
    return _Index(got.column("item_id").to_pylist(), token_rows(got.column("text")), shortest)


def _items(benchmark: DataFrame) -> DataFrame:
    return benchmark.where("text is not null").select(F.col("item_id").cast("long"), "text").distinct()


def leaks(docs: DataFrame, benchmark: DataFrame, least: float = MIN_COVERAGE, shortest: int = SEED, local_bytes: int = LOCAL_BYTES) -> DataFrame:
    """doc_id, n_items, item_id, coverage and contaminated of every row of ``docs``.

    ``n_items`` counts the items (item_id, text) that tiles cover by ``least`` or more, in any order of their passages;
    ``item_id`` and ``coverage`` are the best of them (the least id of equals; null and 0 without one). An item of
    fewer words than ``shortest`` leaks where its words stand as a whole. Null and empty texts, items without words, an
    empty benchmark and an empty table give no leak; repeated rows are judged alike, and only ``doc_id`` and ``text``
    are read. A benchmark of up to ``local_bytes`` goes to every task; a larger one is joined by seeds.
    """
    items = _items(benchmark)
    rows = docs.select(F.col("doc_id").cast("long"), "text")
    if (index := _local_index(items, shortest, local_bytes)) is not None:

        def work(batch: pa.RecordBatch) -> dict:
            out: dict[str, list] = {"n_items": [], "item_id": [], "coverage": []}
            for tokens in token_rows(batch.column("text")):
                found = [(-c, index.ids[k] is None, index.ids[k] or 0, index.ids[k]) for c, k in index.found(tokens, least, shortest)]
                best = min(found, default=(0.0, True, 0, None))
                for name, x in (("n_items", len(found)), ("item_id", best[3]), ("coverage", 0.0 - best[0])):
                    out[name].append(x)
            return out | {"doc_id": batch.column("doc_id")}

        told = map_rows(rows, work, "doc_id long, n_items long, item_id long, coverage double")
    else:
        told = _joined(rows, items, least, shortest)
    return told.withColumn("contaminated", F.col("n_items") > 0)


def _hash(text):
    """Names a text; a null one is empty."""
    return F.sha2(F.coalesce(text, F.lit("")), 256)


def _probes(found: DataFrame, least: float) -> DataFrame:
    """(item, seed): for each item its rarest seeds, so many that the others cover less than ``least`` of its words.

    ``found``: item, seed, place, words, length, docs (texts that have the seed). A text without any of the probes holds
    only seeds that cover too little, so no leak is lost, and a seed that very many texts share makes no pairs.
    """

    def work(frame):
        frame = frame.sort_values(["docs", "seed", "place"], ascending=False)
        words, length = int(frame["words"].iloc[0]), int(frame["length"].iloc[0])
        under = np.zeros(words, bool)
        places, seeds = frame["place"].to_numpy(), frame["seed"].to_numpy()
        kept = len(frame)
        for k, p in enumerate(places):
            under[p : p + length] = True
            if under.sum() >= least * words:
                kept = k
                break
        # all places of a seed go together: a seed that is cut in two stays a probe
        return frame.iloc[kept:][["item", "seed"]].drop_duplicates() if kept < len(seeds) else frame.iloc[:0][["item", "seed"]]

    return found.groupBy("item").applyInPandas(work, "item long, seed long")


def _scored(rows: DataFrame, items: DataFrame, least: float, shortest: int) -> DataFrame:
    """doc (hash of a text), item_id and coverage of every leak, by joins: distinct texts and items that share a probe, then tiles for each such pair."""
    named = items.withColumn("item", F.xxhash64("item_id", "text"))

    def item_seeds(batch: pa.RecordBatch) -> dict:
        tokens = token_rows(batch.column("text"))
        length = [seed_length(t, shortest) for t in tokens]
        windows = [window_hashes(t, n) if n else np.zeros(0, np.uint64) for t, n in zip(tokens, length, strict=True)]
        times = [len(w) for w in windows]
        return {
            "item": np.repeat(batch.column("item").to_numpy(), times), "seed": np.concatenate([*windows, np.zeros(0, np.uint64)]).view(np.int64),
            "place": np.concatenate([*(np.arange(n) for n in times), np.zeros(0, np.int64)]), "words": np.repeat([len(t) for t in tokens], times), "length": np.repeat(length, times),
        }

    asked = map_rows(named.select("item", "text"), item_seeds, "item long, seed long, place long, words long, length int")
    lengths = sorted(r["length"] for r in asked.select("length").distinct().collect())  # at most ``shortest`` values

    def text_seeds(batch: pa.RecordBatch) -> dict:
        windows = [np.unique(np.concatenate([*(window_hashes(t, n) for n in lengths), np.zeros(0, np.uint64)])) for t in token_rows(batch.column("text"))]
        return {"doc": np.repeat(np.array(batch.column("doc").to_pylist(), object), [len(w) for w in windows]).tolist(), "seed": np.concatenate([*windows, np.zeros(0, np.uint64)]).view(np.int64)}

    texts = rows.select(_hash(F.col("text")).alias("doc"), "text").dropDuplicates(["doc"])
    told = map_rows(texts, text_seeds, "doc string, seed long").join(asked.select("seed").distinct(), "seed", "left_semi")
    probes = _probes(asked.join(told.groupBy("seed").agg(F.count("*").alias("docs")), "seed"), least)
    pairs = told.join(probes, "seed").select("doc", "item").distinct()
    both = pairs.join(texts, "doc").join(named.select("item", "item_id", F.col("text").alias("item_text")), "item").select("doc", "item_id", "text", "item_text")

    def work(batch: pa.RecordBatch) -> dict:
        shares = []
        for d, t in zip(token_rows(batch.column("text")), token_rows(batch.column("item_text")), strict=True):
            found = _Index([0], [t], shortest).found(d, least, shortest)
            shares.append(found[0][0] if found else 0.0)
        return {"doc": batch.column("doc"), "item_id": batch.column("item_id"), "coverage": shares}

    return map_rows(both, work, "doc string, item_id long, coverage double").where(F.col("coverage") >= least)


def _joined(rows: DataFrame, items: DataFrame, least: float, shortest: int) -> DataFrame:
    """The rows of ``leaks`` by joins."""
    scored = _scored(rows, items, least, shortest)
    best = scored.groupBy("doc").agg(F.count("*").alias("n_items"), F.min(F.struct(-F.col("coverage"), F.col("item_id").isNull(), "item_id")).alias("best"))
    out = rows.withColumn("doc", _hash(F.col("text"))).join(best, "doc", "left")
    return out.select("doc_id", F.coalesce("n_items", F.lit(0)).cast("long").alias("n_items"), F.col("best.item_id").alias("item_id"), F.coalesce(F.lit(0.0) - F.col("best")["col1"], F.lit(0.0)).alias("coverage"))


def drop_leaks(docs: DataFrame, benchmark: DataFrame, least: float = MIN_COVERAGE, local_bytes: int = LOCAL_BYTES) -> DataFrame:
    """The rows of ``docs`` without a leaked item; columns as given.

    A row is judged by its own text, whatever its id, as in ``leaks``; ``local_bytes`` is as there. A column of ``docs``
    that is named like one made here keeps its values.
    """
    items = _items(benchmark)
    if (index := _local_index(items, SEED, local_bytes)) is not None:
        mark = "_leaks"
        while mark in docs.columns:
            mark += "_"

        def work(batch: pa.RecordBatch) -> dict:
            return {mark: [bool(index.found(t, least, SEED)) for t in token_rows(batch.column("text"))]}

        return add_columns(docs, work, f"{mark} boolean").where(~F.col(mark)).select(*docs.columns)
    bad = _scored(docs.select("text"), items, least, SEED).select(F.col("doc").alias("_bad")).distinct()
    return docs.join(bad, _hash(docs["text"]) == bad["_bad"], "left_anti")
