"""Byte-level BPE by ranks: distinct words are folded by ranked merges, texts are spelled from them, ids are decoded."""

from __future__ import annotations

import base64
import json
from functools import lru_cache

import numpy as np
from stcorr import _tokenizer_assets
import pyarrow as pa
import regex
import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from stcorr.llm.textarrays import map_rows

RANKS = "byte_bpe_multi_50k.tiktoken"
#: Distinct words kept by a Python worker between batches; beyond it the memory is emptied, which costs time only.
KEPT_WORDS = 200_000
#: Words of more bytes are folded one by one with a queue instead of side by side.
WIDE = 32


@lru_cache(maxsize=2)
def ranks(name: str = RANKS) -> dict[bytes, int]:
    """The rank of every byte sequence of a public rank file."""
    with open(_tokenizer_assets.path(name), "rb") as lines:
        return {base64.b64decode(a): int(b) for a, b in map(bytes.split, lines)}


@lru_cache(maxsize=2)
def pieces(name: str = RANKS) -> dict[int, bytes]:
    return {i: p for p, i in ranks(name).items()}


@lru_cache(maxsize=2)
def _pairs(name: str) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Every pair of ids whose joined bytes have a rank: sorted keys left << 32 | right, the rank, and the id of each byte.

    All splits of a piece count, as the merge rule asks only for the rank of the joined bytes.
    """
    table = ranks(name)
    out = [((table[p[:k]] << 32) | table[p[k:]], r) for p, r in table.items() for k in range(1, len(p)) if p[:k] in table and p[k:] in table]
    keys, values = np.array(out, np.int64).T
    order = np.argsort(keys)
    single = np.array([table[bytes([b])] for b in range(256)], np.int64)
    return keys[order], values[order], single


_NONE = np.int64(1 << 40)


def _rank_of(left: np.ndarray, right: np.ndarray, keys: np.ndarray, values: np.ndarray) -> np.ndarray:
    want = (left << 32) | right
    at = np.minimum(np.searchsorted(keys, want), len(keys) - 1)
    return np.where(keys[at] == want, values[at], _NONE)


def _fold_side_by_side(words: list[bytes], name: str) -> list[np.ndarray]:
    """Merges of many short words at once: in each round every word merges its leftmost pair of least rank."""
    keys, values, single = _pairs(name)
    width = max(map(len, words))
    raw = np.frombuffer(b"".join(w.ljust(width, b"\0") for w in words), np.uint8).reshape(len(words), width)
    size = np.array([len(w) for w in words])
    ids = single[raw]
    ids[np.arange(width)[None, :] >= size[:, None]] = -1
    open_ = np.arange(len(words))
    rank = np.full((len(words), width), _NONE)
    for j in range(width - 1):
        live = np.flatnonzero(size > j + 1)
        rank[live, j] = _rank_of(ids[live, j], ids[live, j + 1], keys, values)
    while len(open_):
        best = rank[open_].argmin(1)
        least = rank[open_, best]
        go = least < _NONE
        open_, best, least = open_[go], best[go], least[go]
        if not len(open_):
            break
        ids[open_, best] = least
        shift = np.minimum(np.arange(width)[None, :] + (np.arange(width)[None, :] > best[:, None]), width - 1)
        ids[open_] = np.take_along_axis(ids[open_], shift, 1)
        rank[open_] = np.take_along_axis(rank[open_], shift, 1)
        size[open_] -= 1
        end = size[open_]
        ids[open_[end < width], end[end < width]] = -1
        rank[open_, end - 1] = _NONE
        for side in (0, 1):  # the new piece with its right and its left neighbour
            at = best - side
            ok = (at >= 0) & (at + 1 < end)
            w, p = open_[ok], at[ok]
            rank[w, p] = _rank_of(ids[w, p], ids[w, p + 1], keys, values)
    return [ids[i, : size[i]].astype(np.uint32) for i in range(len(words))]


def _fold_long(word: bytes, name: str) -> np.ndarray:
    """Merges of one long word: a linked list of pieces and a queue of pairs by (rank, place)."""
    import heapq

    keys, values, single = _pairs(name)
    ids = single[np.frombuffer(word, np.uint8)]
    first = _rank_of(ids[:-1], ids[1:], keys, values)
    queue = [(int(r), i) for i, r in enumerate(first.tolist()) if r < _NONE]
    heapq.heapify(queue)
    pair = dict(zip(keys.tolist(), values.tolist(), strict=True)) if len(word) > 4096 else None

    def rank_of(a: int, b: int) -> int:
        if pair is not None:
            return pair.get((a << 32) | b, int(_NONE))
        return int(_rank_of(np.array([a]), np.array([b]), keys, values)[0])

    piece, n = ids.tolist(), len(ids)
    after, before, alive, now = list(range(1, n + 1)), list(range(-1, n - 1)), [True] * n, first.tolist() + [int(_NONE)]
    while queue:
        r, i = heapq.heappop(queue)
        if not alive[i] or now[i] != r:
            continue
        j = after[i]
        piece[i], alive[j], after[i] = r, False, after[j]
        if after[i] < n:
            before[after[i]] = i
        now[j] = int(_NONE)
        for k in (i, before[i]):
            if k >= 0:
                now[k] = rank_of(piece[k], piece[after[k]]) if after[k] < n else int(_NONE)
                if now[k] < _NONE:
                    heapq.heappush(queue, (now[k], k))
    return np.array([piece[i] for i in range(n) if alive[i]], np.uint32)


def fold_words(words: list[bytes], name: str = RANKS, at_once: int = 16_384) -> list[np.ndarray]:
    """Ids of each word. An empty word has none; a word that is itself a piece has its own id."""
    out: list = [None] * len(words)
    table = ranks(name)
    short: list[int] = []
    for i, w in enumerate(words):
        if (whole := table.get(w)) is not None or not w:
            out[i] = np.array([] if whole is None else [whole], np.uint32)
        elif len(w) > WIDE:
            out[i] = _fold_long(w, name)
        else:
            short.append(i)
    short.sort(key=lambda i: len(words[i]))
    for k in range(0, len(short), at_once):
        some = short[k : k + at_once]
        for i, ids in zip(some, _fold_side_by_side([words[i] for i in some], name), strict=True):
            out[i] = ids
    return out


_kept: dict[str, dict[str, bytes]] = {}


@lru_cache(maxsize=2)
def _pattern(text: str):
    return regex.compile(text)


def encode_texts(texts: list[str], name: str = RANKS, pattern: str = _tokenizer_assets.PATTERN) -> list[bytes]:
    """Ids of each text as little-endian unsigned 32-bit integers; each match of the pattern is a word of its own."""
    known = _kept.setdefault(name, {})
    if len(known) > KEPT_WORDS:
        known.clear()
    words = [_pattern(pattern).findall(t) for t in texts]
    new = list({w for some in words for w in some if w not in known})
    for w, ids in zip(new, fold_words([w.encode() for w in new], name), strict=True):
        known[w] = ids.tobytes()
    return [b"".join(map(known.__getitem__, some)) for some in words]


def decode_ids(ids: bytes, name: str = RANKS) -> bytes:
    """The bytes of the ids' pieces, one after the other."""
    return b"".join(map(pieces(name).__getitem__, np.frombuffer(ids, "<u4").tolist()))


def encode_documents(docs: DataFrame, name: str = RANKS, pattern: str = _tokenizer_assets.PATTERN) -> DataFrame:
    """doc_id, ids (little-endian binary) and the bytes decoded from them, of every row; nothing is shuffled.

    A null text is empty and has no ids. Repeated rows are encoded each, an empty table gives no rows. Only ``doc_id``
    and ``text`` are read, so other columns cannot clash.
    """

    def work(batch: pa.RecordBatch) -> dict:
        ids: list[bytes] = []
        texts = [t or "" for t in batch.column("text").to_pylist()]
        for k in range(0, len(texts), 1000):
            ids += encode_texts(texts[k : k + 1000], name, pattern)
        return {"doc_id": batch.column("doc_id"), "ids": ids, "decoded": [decode_ids(x, name) for x in ids]}

    return map_rows(docs.select(F.col("doc_id").cast("long"), "text"), work, "doc_id long, ids binary, decoded binary")


# --- the same fold as Spark expressions -------------------------------------------------------------------------


def _two_places(piece: bytes, bits: int) -> tuple[int, int]:
    """The two slots that a piece may stand in, from the hash function that Spark has too."""
    h = xxhash.xxh64_intdigest(piece, 42)
    return h & ((1 << bits) - 1), (h >> bits) & ((1 << bits) - 1)


def _dealt(table: dict[bytes, int]) -> tuple[list[str], list[int], int]:
    """Slots with the hex of a piece (or nothing) and its rank, so that every piece is in one of its two slots."""
    bits = max(4, (2 * len(table) + 1).bit_length())
    while True:
        slot: list[bytes | None] = [None] * (1 << bits)
        for piece in table:
            at = _two_places(piece, bits)[0]
            for _ in range(500):
                piece, slot[at] = slot[at], piece
                if piece is None:
                    break
                a, b = _two_places(piece, bits)
                at = b if at == a else a
            else:
                break
        else:
            return ["" if p is None else p.hex().upper() for p in slot], [-1 if p is None else table[p] for p in slot], bits
        bits += 1


class RankColumns:
    """A literal rank map as two literal arrays: a look-up reads two places, however many ranks there are."""

    def __init__(self, table: dict[bytes, int]):
        keys, values, self.bits = _dealt(table)
        # literals that the optimiser folds to constants, so that no plan holds an expression per entry
        self.keys, self.values = F.from_json(F.lit(json.dumps(keys)), "array<string>"), F.from_json(F.lit(json.dumps(values)), "array<int>")

    def rank(self, piece: Column) -> Column:
        """The rank of a binary piece, null if it has none."""
        h, mask = F.xxhash64(piece), F.lit((1 << self.bits) - 1)
        a, b = h.bitwiseAND(mask).cast("int"), F.shiftrightunsigned(h, self.bits).bitwiseAND(mask).cast("int")
        return F.when(F.get(self.keys, a) == F.hex(piece), F.get(self.values, a)).when(F.get(self.keys, b) == F.hex(piece), F.get(self.values, b))


def fold_expression(word: Column, table: RankColumns) -> Column:
    """Ids of one word (binary) by higher-order functions alone.

    ``aggregate`` walks as many rounds as the word has bytes. Each round finds the least rank over neighbouring
    pieces and joins its leftmost pair. It is exact; the README has figures.
    """
    none = F.lit((1 << 31) - 1)
    start = F.transform(F.sequence(F.lit(1), F.octet_length(word)), lambda i: F.substring(word, i, F.lit(1)))

    def merge(parts: Column, _round: Column) -> Column:
        scored = F.transform(F.slice(parts, 1, F.greatest(F.size(parts) - 1, F.lit(0))), lambda p, i: F.struct(F.coalesce(table.rank(F.concat(p, F.get(parts, i + 1))), none).alias("r"), i.alias("i")))
        best = F.array_min(scored)
        joined = F.concat(F.slice(parts, 1, best["i"]), F.array(F.concat(F.get(parts, best["i"]), F.get(parts, best["i"] + 1))), F.slice(parts, best["i"] + 3, F.size(parts)))
        return F.when((F.size(parts) > 1) & (best["r"] < none), joined).otherwise(parts)

    folded = F.aggregate(F.sequence(F.lit(1), F.octet_length(word)), start, merge)
    return F.when(F.octet_length(word) > 0, F.transform(folded, lambda p: table.rank(p))).otherwise(F.array().cast("array<int>"))


def encode_words_native(words: DataFrame, table: dict[bytes, int], column: str = "word") -> DataFrame:
    """Distinct words (binary) with their ids, by Spark higher-order functions over a literal rank map."""
    return words.select(column).distinct().withColumn("ids", fold_expression(F.col(column), RankColumns(table)))


def decode_native(ids: Column, table: dict[bytes, int]) -> Column:
    """The binary pieces of ``ids`` concatenated, by Spark functions over a literal array with a piece for each id."""
    by_id = {i: p.hex().upper() for p, i in table.items()}
    pieces_ = F.from_json(F.lit(json.dumps([by_id.get(i, "") for i in range(max(by_id, default=-1) + 1)])), "array<string>")
    return F.unhex(F.array_join(F.transform(ids, lambda i: F.get(pieces_, i)), ""))
