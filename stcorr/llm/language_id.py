"""Language identification with hyperdimensional profiles of letter trigrams."""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from stcorr.llm.common import most_common
from stcorr.llm.textarrays import add_columns, map_rows

DIMENSIONS = 1024
SEED = 20240229
#: Letters a-z, a mark for everything between words, and 37 classes that all other letters are dealt to.
SYMBOLS = 64
_GRAMS = SYMBOLS**3
MOST_LANGUAGES = 1024
UNKNOWN = "und"
#: The pipeline rejects a text of so many characters whose best cosine is lower; a shorter one has a low cosine by chance.
MIN_COSINE, MIN_CHARS = 0.2, 400


def _symbol_table() -> np.ndarray:
    """The symbol of every code point: 0 between words, 1 to 26 for a-z in either case, 27 to 63 for other letters."""
    table = np.zeros(0x110000, np.uint8)
    for c in range(0x110000):
        if 0xD800 <= c < 0xE000:
            continue
        ch = chr(c)
        if ch.isalpha():
            low = ord(ch.lower()[0])
            table[c] = low - 96 if 97 <= low <= 122 else 27 + (low * 2654435761 >> 7) % 37
    return table


_memory: dict[str, np.ndarray] = {}


def _remember(name: str, make) -> np.ndarray:
    if name not in _memory:
        _memory[name] = make()
    return _memory[name]


def letter_vectors(dimensions: int = DIMENSIONS) -> np.ndarray:
    """A random vector of +1 and -1 for every symbol, the same everywhere."""
    return np.random.default_rng(SEED).choice(np.array([-1, 1], np.int8), (SYMBOLS, dimensions))


def gram_vectors(grams: np.ndarray, dimensions: int = DIMENSIONS) -> np.ndarray:
    """Trigram vectors: the letters' vectors, rotated by their place in the trigram, bound by multiplication."""
    letters = _remember(f"letters{dimensions}", lambda: letter_vectors(dimensions))
    a, b, c = grams // SYMBOLS**2, grams // SYMBOLS % SYMBOLS, grams % SYMBOLS
    return np.roll(letters, 2, 1)[a] * np.roll(letters, 1, 1)[b] * letters[c]


def text_grams(text: str) -> np.ndarray:
    """Codes of all trigrams of letters and word marks; runs of other characters are one mark; none without a letter."""
    points = np.frombuffer(text.encode("utf-32-le", "surrogatepass"), np.uint32)
    symbols = _remember("symbols", _symbol_table)[points].astype(np.int64)
    letters = symbols > 0
    if not letters.any():
        return np.zeros(0, np.int64)
    keep = letters.copy()
    keep[1:] |= letters[:-1]
    symbols = np.concatenate([[0], symbols[keep], [0]])
    if symbols[1] == 0:
        symbols = symbols[1:]
    if len(symbols) > 2 and symbols[-2] == 0:
        symbols = symbols[:-1]
    return symbols[:-2] * SYMBOLS**2 + symbols[1:-1] * SYMBOLS + symbols[2:]


@dataclass(frozen=True)
class Prototypes:
    languages: list[str]
    vectors: np.ndarray  # one row per language


def learn(docs: DataFrame, train: Column, dimensions: int = DIMENSIONS, most: int = MOST_LANGUAGES) -> Prototypes:
    """Bundles the trigram vectors of all training documents with a language; each task sends one vector per language.

    A document weighs 1 whatever its length; a repeated one counts each time. Null languages and documents without
    letters teach nothing. Beyond ``most`` languages those of the fewest documents (of equals the later names) teach
    nothing either: the column then holds something else than languages, and texts are still told by the others.
    """

    def work(batch: pa.RecordBatch) -> dict:
        grams = [text_grams(t) for t in batch.column("text").to_pylist()]
        langs = np.array(batch.column("lang").to_pylist(), object)
        names, rows = [], []
        for lang in sorted(set(langs.tolist())):  # one language at a time, as its trigram counts take 2 MB
            own = [g for g, x in zip(grams, langs, strict=True) if x == lang and len(g)]
            if not own:
                continue
            weights = np.bincount(np.concatenate(own), np.repeat([1 / len(g) for g in own], [len(g) for g in own]), _GRAMS)
            used = np.flatnonzero(weights)
            total = np.zeros(dimensions)
            for k in range(0, len(used), 8192):
                total += weights[used[k : k + 8192]] @ gram_vectors(used[k : k + 8192], dimensions)
            names.append(lang)
            rows.append(total.tolist())
        return {"lang": names, "v": rows}

    some = docs.where(train & F.col("lang").isNotNull() & F.col("text").isNotNull()).select("lang", "text")
    known = most_common(some, "lang", most)
    taught = map_rows(some.where(F.col("lang").isin(known)) if len(known) == most else some, work, "lang string, v array<double>")
    merged = taught.select("lang", F.posexplode("v").alias("i", "x")).groupBy("lang", "i").agg(F.sum("x").alias("x"))
    rows = merged.toPandas()  # at most ``most`` vectors
    names = sorted(rows["lang"].unique())
    vectors = np.zeros((len(names), dimensions))
    vectors[np.searchsorted(names, rows["lang"]), rows["i"]] = rows["x"]
    return Prototypes(names, vectors / np.maximum(np.linalg.norm(vectors, axis=1, keepdims=True), 1e-12))


def cosines(texts: list[str | None], prototypes: Prototypes) -> np.ndarray:
    """Cosine of each text's bundle with each prototype; rows of a text without letters are NaN."""
    dimensions = prototypes.vectors.shape[1]
    out = np.full((len(texts), len(prototypes.languages)), np.nan)
    for low in range(0, len(texts), 64):
        grams = [text_grams(t or "") for t in texts[low : low + 64]]
        used, at = np.unique(np.concatenate(grams), return_inverse=True)
        if not len(used):
            continue
        owner = np.repeat(np.arange(len(grams)), [len(g) for g in grams])
        bundle = np.zeros((len(grams), dimensions), np.float32)
        counts = np.bincount(owner * len(used) + at, minlength=len(grams) * len(used)).reshape(len(grams), -1).astype(np.float32)
        for k in range(0, len(used), 4096):
            bundle += counts[:, k : k + 4096] @ gram_vectors(used[k : k + 4096], dimensions).astype(np.float32)
        norm = np.linalg.norm(bundle, axis=1, keepdims=True)
        with np.errstate(divide="ignore", invalid="ignore"):
            out[low : low + 64] = np.where(np.bincount(owner, minlength=len(grams))[:, None] > 0, (bundle @ prototypes.vectors.T.astype(np.float32)) / norm, np.nan)
    return np.clip(out, -1, 1)


def identify(docs: DataFrame, prototypes: Prototypes) -> DataFrame:
    """``docs`` with ``lang_pred`` and ``score`` (the larger of 0 and the best cosine) for every row; no shuffle.

    ``und`` with score 0 for a null text, a text without letters, or no prototypes. Ties go to the first language in
    the order of their names. Repeated rows are told alike, an empty table stays empty. Columns named lang_pred or
    score are replaced.
    """

    def work(batch: pa.RecordBatch) -> dict:
        values = cosines(batch.column("text").to_pylist(), prototypes)
        names = np.array([*prototypes.languages, UNKNOWN], object)
        if not values.shape[1]:
            return {"lang_pred": [UNKNOWN] * batch.num_rows, "score": np.zeros(batch.num_rows)}
        good = ~np.isnan(values).any(1)
        best = np.nan_to_num(values, nan=-2).argmax(1)
        score = np.where(good, np.maximum(0, values[np.arange(len(values)), best]), 0.0)
        return {"lang_pred": names[np.where(good, best, len(names) - 1)].tolist(), "score": score}

    return add_columns(docs, work, "lang_pred string, score double")
