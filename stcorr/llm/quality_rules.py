"""Word, line and symbol rules, and Jensen-Shannon distance to language references."""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from stcorr.llm.common import most_common, stored
from stcorr.llm.textarrays import BLANK, flat, map_rows, slices, trimmed, window_hashes, word_bounds, word_hashes

# Symbol characters of the base rule.
SYMBOLS = "#*$%&|<>"
BLANKS = " \t\n\x0b\x0c\r"

CHAR_CLASSES = ("lower", "upper", "digit", "blank", "stop", "symbol", "control", "beyond_ascii")
MIN_WORDS = 50
#: Guards: a histogram with fewer words or characters than this is too short to judge.
GUARD_WORDS, GUARD_CHARS = 50, 200
#: Largest distances (0 to 1) from the nearest language reference.
MAX_CHAR_DISTANCE, MAX_WORD_DISTANCE = 0.28, 0.45
#: Words (A-Z as a-z) are dealt by hash to 2**WORD_BITS bins; a language's COMMON_BINS fullest ones are its common words,
#: MOST_BINS at most over all languages. All other words are one bin.
WORD_BITS, COMMON_BINS, MOST_BINS = 13, 48, 1024
#: Languages that get a reference: those of the most documents.
MOST_LANGUAGES = 1024

_CLASS = np.full(256, 6, np.int64)
_CLASS[list(range(97, 123))] = 0
_CLASS[list(range(65, 91))] = 1
_CLASS[list(range(48, 58))] = 2
_CLASS[BLANK] = 3
_CLASS[[ord(c) for c in "!\"'(),-./:;?"]] = 4
_CLASS[[ord(c) for c in "#$%&*+<=>@[\\]^_`{|}~"]] = 5
_CLASS[0xC0:] = 7
_CLASS[0x80:0xC0] = 8  # continuation bytes belong to no class
_SYMBOL = np.zeros(256, np.int64)
_SYMBOL[[ord(c) for c in SYMBOLS]] = 1
_HEAD = np.ones(256, np.int64)
_HEAD[0x80:0xC0] = 0
_HEAD[BLANK] = 0


def word_bins(hashes: np.ndarray) -> np.ndarray:
    """The bin of each word hash."""
    return (hashes >> np.uint64(64 - WORD_BITS)).astype(np.int64)


def _char_classes(part: np.ndarray, row: np.ndarray, rows: int) -> np.ndarray:
    """Characters of each class by row."""
    return np.bincount(row * 9 + _CLASS[part], minlength=9 * rows).reshape(rows, 9)[:, :8]


def measures(column: pa.Array, bins: np.ndarray | None = None) -> dict[str, np.ndarray]:
    """Counts and the two histograms for each row of a text column; a null is an empty text.

    ``bins`` are the common words' bins; the word histogram has one place for each and a last one for all other words.
    """
    bins = np.zeros(0, np.int64) if bins is None else bins
    place = np.full(1 << WORD_BITS, len(bins))
    place[bins] = np.arange(len(bins))
    data, offs = flat(column)
    n = len(offs) - 1
    texts = column.to_pylist()
    out = {k: np.zeros(n, np.int64) for k in ("n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words")}
    chars, words = np.zeros((n, len(CHAR_CLASSES))), np.zeros((n, len(bins) + 1))
    for low, high in slices(offs):
        part, at, k = data[offs[low] : offs[high]], offs[low : high + 1] - offs[low], high - low
        if not len(part):
            continue
        row = np.repeat(np.arange(k), np.diff(at))
        starts, ends, first = word_bounds(part, at)
        count = np.diff(first)
        out["n_words"][low:high] = count
        out["word_chars"][low:high] = np.bincount(row, _HEAD[part], k)
        out["n_symbols"][low:high] = np.bincount(row, _SYMBOL[part], k)
        chars[low:high] = _char_classes(part, row, k)
        owner = np.repeat(np.arange(k), count)
        bin_ = place[word_bins(word_hashes(part, starts, ends, lower=True))]
        words[low:high] = np.bincount(owner * (len(bins) + 1) + bin_, minlength=k * (len(bins) + 1)).reshape(k, -1)
        triples = window_hashes(word_hashes(part, starts, ends, lower=False), 3)
        if len(triples):
            inside = owner[:-2] == owner[2:]
            order = np.lexsort((triples, owner[:-2]))
            order = order[inside[order]]
            same = (triples[order][1:] == triples[order][:-1]) & (owner[order][1:] == owner[order][:-1])
            twice = np.zeros(len(triples), bool)
            twice[order[1:][same]] = True
            twice[order[:-1][same]] = True
            covered = np.zeros(len(owner), bool)
            for j in range(3):
                covered[j : j + len(twice)] |= twice
            out["n_repeat_words"][low:high] = np.bincount(owner, covered, k)
    for i, text in enumerate(texts):
        if text and "\n" in text:
            lines = [x for x in text.split("\n") if x.strip(BLANKS)]
            out["n_dup_lines"][i] = len(lines) - len(set(lines))
    return out | {"chars": chars, "words": words}


def _share(x: np.ndarray) -> np.ndarray:
    return x / np.maximum(x.sum(-1, keepdims=True), 1)


def js_distance(p: np.ndarray, q: np.ndarray) -> np.ndarray:
    """Square root of the Jensen-Shannon divergence in bits, 0 (equal) to 1 (nothing shared), along the last axis."""
    m = (p + q) / 2

    def part(a: np.ndarray) -> np.ndarray:
        with np.errstate(divide="ignore", invalid="ignore"):
            return np.where(a > 0, a * np.log2(a / m), 0).sum(-1)

    return np.sqrt(np.clip((part(p) + part(q)) / 2, 0, 1))


@dataclass(frozen=True)
class References:
    """Shares of character classes and of common words in each language, one row per language."""

    languages: list[str]
    bins: np.ndarray
    chars: np.ndarray
    words: np.ndarray


def _summed(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Per language, over a task's documents: summed shares of character classes, then of word bins."""
    width = len(CHAR_CLASSES) + (1 << WORD_BITS)
    held: dict[str, np.ndarray] = {}

    def out() -> pa.RecordBatch:
        rows = [(lang, i, v[i]) for lang, v in held.items() for i in np.flatnonzero(v).tolist()]
        return pa.RecordBatch.from_arrays([pa.array([r[k] for r in rows], t) for k, t in enumerate((pa.string(), pa.int32(), pa.float64()))], names=["lang", "i", "x"])

    for batch in batches:
        langs = np.array(batch.column("lang").to_pylist(), object)
        data, offs = flat(batch.column("text"))
        for low, high in slices(offs):
            part, at, k = data[offs[low] : offs[high]], offs[low : high + 1] - offs[low], high - low
            starts, ends, first = word_bounds(part, at)
            count = np.diff(first)
            long = count >= GUARD_WORDS
            chars = _share(_char_classes(part, np.repeat(np.arange(k), np.diff(at)), k).astype(float))
            owner = np.repeat(np.arange(k), count)
            bin_ = word_bins(word_hashes(part, starts, ends, lower=True))
            for lang in set(langs[low:high][long].tolist()):
                own = long & (langs[low:high] == lang)
                total = held.setdefault(lang, np.zeros(width))
                total[: len(CHAR_CLASSES)] += chars[own].sum(0)
                mine = own[owner]
                total[len(CHAR_CLASSES) :] += np.bincount(bin_[mine], 1 / count[owner[mine]], 1 << WORD_BITS)
            if len(held) > 64:  # a task holds few languages at once, whatever the column has
                yield out()
                held.clear()
    if held:
        yield out()


def references(docs: DataFrame, most: int = MOST_LANGUAGES) -> References:
    """Mean histograms of each language over all its documents that reach the word guard.

    Common words come from the corpus: of each language the bins that hold most of its words. A task sends one sum per
    language, bin and class in use; the driver gets at most that many per language. Beyond ``most`` languages those of
    the fewest documents get no reference: then the column holds something else than languages, and every text is
    still judged by the others.
    """
    names = most_common(docs, "lang", most)
    some = docs.where("lang is not null").select("lang", "text")
    sums = (some.where(F.col("lang").isin(names)) if len(names) == most else some).mapInArrow(lambda b: trimmed(_summed(b)), "lang string, i int, x double")
    merged = stored(sums.groupBy("lang", "i").agg(F.sum("x").alias("x")))
    # of each language its classes and fullest bins, and how much there is in all
    k, rank = len(CHAR_CLASSES), W.partitionBy("lang", F.col("i") >= len(CHAR_CLASSES)).orderBy(F.desc("x"), "i")
    kept = merged.withColumn("r", F.row_number().over(rank)).where((F.col("i") < k) | (F.col("r") <= COMMON_BINS)).select("lang", "i", "x").collect()
    found: dict[str, dict[int, float]] = {}
    for lang, i, x in kept:
        found.setdefault(lang, {})[i] = x
    languages = sorted(found)
    best: dict[int, float] = {}
    total = {lang: sum(x for i, x in h.items() if i < k) for lang, h in found.items()}
    for lang, h in found.items():
        for i, x in h.items():
            if i >= k:
                best[i - k] = max(best.get(i - k, 0.0), x / total[lang])
    bins = np.array(sorted(sorted(best, key=lambda b: (-best[b], b))[:MOST_BINS]), np.int64)
    # every language's share of every chosen bin
    rows = merged.where(F.col("i").isin([int(b) + k for b in bins])).collect() if len(bins) else []
    chars, words = np.zeros((len(languages), k)), np.zeros((len(languages), len(bins) + 1))
    for j, lang in enumerate(languages):
        chars[j] = [found[lang].get(i, 0.0) / total[lang] for i in range(k)]
    at = {lang: j for j, lang in enumerate(languages)}
    for lang, i, x in rows:
        words[at[lang], np.searchsorted(bins, i - k)] = x / total[lang]
    words[:, -1] = np.maximum(0, 1 - words[:, :-1].sum(1))
    return References(languages, bins, chars, words)


def quality_rules(docs: DataFrame, refs: References, max_char: float = MAX_CHAR_DISTANCE, max_word: float = MAX_WORD_DISTANCE) -> DataFrame:
    """Counts, the base verdict, distances to the nearest language reference and ``kept`` of every row.

    A null text is empty: no words, so it fails the base rule and its distances are null. A histogram shorter
    than its guard has a null distance and cannot fail. Repeated rows are judged alike. No references (an empty
    table): all distances are null. Only ``doc_id`` and ``text`` are read, so other columns cannot clash.
    """
    ref_chars, ref_words, bins = refs.chars, refs.words, refs.bins

    def nearest(x: np.ndarray, ref: np.ndarray, enough: np.ndarray) -> np.ndarray:
        if not len(ref):
            return np.full(len(x), np.nan)
        return np.where(enough, np.min([js_distance(x, r) for r in ref], axis=0), np.nan)

    def work(batch: pa.RecordBatch) -> dict:
        x = measures(batch.column("text"), bins)
        n, rep = x["n_words"], x["n_repeat_words"]
        failed = (n < MIN_WORDS) | (100 * rep > 50 * n)
        dc = nearest(_share(x["chars"]), ref_chars, x["chars"].sum(1) >= GUARD_CHARS)
        dw = nearest(_share(x["words"]), ref_words, n >= GUARD_WORDS)
        kept = ~failed & ~(dc > max_char) & ~(dw > max_word)
        same = {c: x[c] for c in ("n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words")}
        far = {c: pa.array(d, pa.float64(), mask=np.isnan(d)) for c, d in (("char_distance", dc), ("word_distance", dw))}
        return same | far | {"doc_id": batch.column("doc_id"), "base_failed": failed, "kept": kept}

    schema = "doc_id long, n_words long, word_chars long, n_symbols long, n_dup_lines long, n_repeat_words long, base_failed boolean, char_distance double, word_distance double, kept boolean"
    return map_rows(docs.select(F.col("doc_id").cast("long"), "text"), work, schema)
