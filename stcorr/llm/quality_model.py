"""Quality classifier: naive Bayes log-count ratios scale n-gram indicators of a linear support vector machine."""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from stcorr.llm.common import bounded
from stcorr.llm.textarrays import flat, map_rows, word_bounds, word_hashes

#: Byte trigrams and words are hashed to so many indicators each.
TRIGRAM_BITS, WORD_BITS = 16, 16
WIDTH = (1 << TRIGRAM_BITS) + (1 << WORD_BITS)
#: About so many labelled rows of each class are fitted, taken by a hash of the id; the log-count ratios use all.
FIT_ROWS_PER_CLASS = 3000
#: And so many rows fewer, if they are long, that about this many indicators of each class are in the one task that fits.
FIT_INDICATORS_PER_CLASS = 1 << 24
ROUNDS, COST, SMOOTH = 12, 0.2, 1.0
THRESHOLD = 0.7


def indicators(column: pa.Array) -> list[np.ndarray]:
    """The sorted distinct indicators of each text: hashed trigrams of its bytes, and hashed words in lower case."""
    data, offs = flat(column)
    out = []
    flags = np.zeros(WIDTH, bool)
    for i in range(len(offs) - 1):
        part = data[offs[i] : offs[i + 1]]
        flags[:] = False
        if len(part):
            x = np.concatenate([[0], part, [0]]).astype(np.uint64)
            code = (x[:-2] << np.uint64(16)) | (x[1:-1] << np.uint64(8)) | x[2:]
            flags[(code * np.uint64(0x9E3779B97F4A7C15) >> np.uint64(64 - TRIGRAM_BITS)).astype(np.int64)] = True
            starts, ends, _ = word_bounds(part, np.array([0, len(part)]))
            flags[(1 << TRIGRAM_BITS) + (word_hashes(part, starts, ends, lower=True) >> np.uint64(64 - WORD_BITS)).astype(np.int64)] = True
        out.append(np.flatnonzero(flags))
    return out


@dataclass(frozen=True)
class Model:
    weights: np.ndarray
    slope: float
    offset: float

    def margins(self, rows: list[np.ndarray]) -> np.ndarray:
        # long texts set many indicators: the margin is per root of their number, as in training
        return np.array([self.weights[r].sum() / np.sqrt(max(len(r), 1)) for r in rows])

    def scores(self, rows: list[np.ndarray]) -> np.ndarray:
        return 1 / (1 + np.exp(-np.clip(self.slope * self.margins(rows) + self.offset, -40, 40)))


def log_count_ratios(labelled: DataFrame, smooth: float = SMOOTH) -> tuple[np.ndarray, dict[int, int], dict[int, int]]:
    """Log ratio of the smoothed shares of each indicator in the two classes, over all labelled rows, and the rows and indicators of each class.

    A task sends one count per used indicator and class, so the driver gets at most two counts per indicator.
    """

    def work(batch: pa.RecordBatch) -> dict:
        label = np.array(batch.column("label").to_pylist())
        rows = indicators(batch.column("text"))
        out: dict[str, list] = {"label": [], "i": [], "n": []}
        for y in (0, 1):
            own = [r for r, v in zip(rows, label, strict=True) if v == y]
            counts = np.bincount(np.concatenate([*own, np.full(len(own), WIDTH)]), minlength=WIDTH + 1) if own else np.zeros(0, np.int64)
            used = np.flatnonzero(counts)
            out["label"] += [y] * len(used)
            out["i"] += used.tolist()
            out["n"] += counts[used].tolist()
        return out

    counts = map_rows(labelled, work, "label int, i int, n long").groupBy("label", "i").agg(F.sum("n").alias("n")).toPandas()
    both = np.zeros((2, WIDTH + 1))
    both[counts["label"], counts["i"]] = counts["n"]
    size = {y: int(both[y, WIDTH]) for y in (0, 1)}
    filled = {y: int(both[y, :WIDTH].sum()) for y in (0, 1)}
    share = both[:, :WIDTH] + smooth
    share /= share.sum(1, keepdims=True)
    return np.log(share[1] / share[0]), size, filled


def dual_coordinate_descent(rows: list[np.ndarray], scale: np.ndarray, y: np.ndarray, cost: np.ndarray, rounds: int = ROUNDS, seed: int = 7) -> np.ndarray:
    """Weights of a linear machine with hinge loss, one dual variable at a time in random order.

    ``rows`` are indicators, ``scale`` their values (of the same sign and size in every row), divided by the root of
    the number of a row's indicators. There is no bias: short texts would follow it alone. Public algorithm: each step solves for
    one dual variable exactly and clips it to [0, cost].
    """
    rng = np.random.default_rng(seed)
    w = np.zeros(len(scale))
    value = [scale[r] / np.sqrt(max(len(r), 1)) for r in rows]
    square = np.array([v @ v for v in value]) + 1e-9
    alpha = np.zeros(len(rows))
    for _ in range(rounds):
        moved = 0.0
        for i in rng.permutation(len(rows)):
            gradient = y[i] * (w[rows[i]] @ value[i]) - 1
            new = min(max(alpha[i] - gradient / square[i], 0.0), cost[i])
            if (step := (new - alpha[i]) * y[i]) != 0.0:
                w[rows[i]] += step * value[i]
                alpha[i] = new
                moved = max(moved, abs(step))
        if moved < 1e-4:
            break
    return w


def _calibrated(margin: np.ndarray, y: np.ndarray, positive: float) -> tuple[float, float]:
    """Slope and offset of a logistic curve over the margins, classes weighing as they do among all labelled rows, by Newton steps."""
    target = (y > 0).astype(float)
    weight = np.where(target > 0, positive / max(target.sum(), 1), (1 - positive) / max((1 - target).sum(), 1))
    x = np.column_stack([margin, np.ones(len(margin))])
    beta = np.array([1.0, 0.0])
    for _ in range(50):
        p = 1 / (1 + np.exp(-np.clip(x @ beta, -30, 30)))
        gradient = x.T @ (weight * (p - target)) + 1e-3 * beta
        hessian = (x * (weight * p * (1 - p))[:, None]).T @ x + 1e-3 * np.eye(2)
        step = np.linalg.solve(hessian, gradient)
        beta -= np.clip(step, -2, 2)
        if np.abs(step).max() < 1e-8:
            break
    return float(max(beta[0], 1e-3)), float(beta[1])


def fit(docs: DataFrame, labels: DataFrame, train: Column, per_class: int = FIT_ROWS_PER_CLASS, indicators_per_class: int = FIT_INDICATORS_PER_CLASS) -> Model:
    """Log-count ratios over all labelled training rows, then the machine over about ``per_class`` rows of each class.

    Fewer rows are fitted where they hold more than ``indicators_per_class`` indicators. They are those with the
    smallest hashes of their ids, so they are the same in every run. With fewer than two classes every score is that
    of the one class there is (1, 0, or 0.5 without labels). Rows with a null label or text teach nothing; a row that
    is repeated counts each time; of several labels of one id the larger counts. Other columns cannot clash.
    """
    known = labels.where(train & F.col("quality").isin(0, 1)).groupBy("doc_id").agg(F.max("quality").cast("int").alias("label"))
    if bounded(labels.count(), 16):  # a checked size; more labels are joined by a shuffle
        known = F.broadcast(known)
    labelled = docs.where(train & F.col("text").isNotNull()).select("doc_id", "text").join(known, "doc_id")
    ratios, size, filled = log_count_ratios(labelled.select("text", "label"))
    if not size[0] or not size[1]:
        base = 20.0 if size[1] else -20.0 if size[0] else 0.0
        return Model(np.zeros(WIDTH), 1.0, base)
    share = {y: min(1.0, per_class / size[y], indicators_per_class / max(filled[y], 1)) for y in (0, 1)}
    rate = F.when(F.col("label") == 1, F.lit(share[1])).otherwise(F.lit(share[0]))
    draw = (F.shiftrightunsigned(F.xxhash64("doc_id"), 11) + F.lit(0.5)) / F.lit(float(1 << 53))

    def wide(batch: pa.RecordBatch) -> dict:
        return {"label": batch.column("label"), "doc_id": batch.column("doc_id"), "x": [r.astype(np.int32).tobytes() for r in indicators(batch.column("text"))]}

    taken = map_rows(labelled.where(draw < rate).select("doc_id", "text", "label"), wide, "doc_id long, label int, x binary")

    def solve(frame):
        import pandas as pd

        frame = frame.sort_values(["doc_id", "label"])
        rows = [np.frombuffer(x, np.int32) for x in frame["x"]]
        y = np.where(frame["label"].to_numpy() > 0, 1.0, -1.0)
        mean = {v: max((y == v).sum(), 1) for v in (-1.0, 1.0)}
        cost = np.array([COST * len(y) / (2 * mean[v]) for v in y])
        w = dual_coordinate_descent(rows, ratios, y, cost)
        model = Model(w * ratios, 1.0, 0.0)
        slope, offset = _calibrated(model.margins(rows), y, size[1] / (size[0] + size[1]))
        return pd.DataFrame({"w": [model.weights.astype(np.float32).tobytes()], "slope": [slope], "offset": [offset]})

    row = taken.withColumn("_one", F.lit(0)).groupBy("_one").applyInPandas(solve, "w binary, slope double, offset double").first()
    return Model(np.frombuffer(row["w"], np.float32).astype(float), row["slope"], row["offset"])


def score(docs: DataFrame, model: Model, threshold: float = THRESHOLD) -> DataFrame:
    """doc_id, score and predicted of every row; nothing is shuffled.

    A null text scores as an empty one, repeated rows score alike, an empty table gives no rows. Only doc_id and text
    are read, so other columns cannot clash.
    """

    def work(batch: pa.RecordBatch) -> dict:
        s = model.scores(indicators(batch.column("text")))
        return {"doc_id": batch.column("doc_id"), "score": s, "predicted": (s >= threshold).astype(np.int32)}

    return map_rows(docs.select(F.col("doc_id").cast("long"), "text"), work, "doc_id long, score double, predicted int")
