"""Token counts of whole texts; huge texts are encoded in overlapping chunks and spliced where that is proven exact."""

from __future__ import annotations

from functools import lru_cache

import numpy as np
from stcorr import _tokenizer_assets
import pyarrow as pa
import sentencepiece
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from stcorr.llm.textarrays import map_rows

MODEL = "piece_bpe_32k.model"
#: Texts of more bytes are encoded in chunks.
CHUNK_BYTES, OVERLAP_BYTES = 1 << 16, 256
TOKEN_LIMIT = 4096


@lru_cache(maxsize=4)
def model(name: str) -> sentencepiece.SentencePieceProcessor:
    return sentencepiece.SentencePieceProcessor(model_file=_tokenizer_assets.path(name))


@lru_cache(maxsize=4)
def joinable_pairs(name: str) -> frozenset[str]:
    """All pairs of neighbouring characters inside some piece of the vocabulary.

    Merges only ever make pieces of the vocabulary. Where two neighbouring characters are in none, no merge can
    join across them, whatever stands around: the encoding of the whole is that of the left part followed by
    that of the right part. That is the proof behind every splice.
    """
    m = model(name)
    pieces = (m.id_to_piece(i) for i in range(m.get_piece_size()) if not (m.is_byte(i) or m.is_control(i) or m.is_unknown(i)))
    return frozenset(p[i : i + 2] for p in pieces for i in range(len(p) - 1))


def _last_char(raw: bytes, end: int) -> str:
    low = end - 1
    while low > 0 and raw[low] & 0xC0 == 0x80:
        low -= 1
    return raw[low:end].decode()


def _stable(raw: bytes, at: int, pairs: frozenset[str]) -> bool:
    """Whether a cut before the lone blank at byte ``at`` is proven: the mark that stands for it begins a token, whatever is before."""
    return 0 < at < len(raw) - 1 and raw[at] == 0x20 != raw[at - 1] and raw[at + 1] != 0x20 and _last_char(raw, at) + "\u2581" not in pairs


def _char_start(raw: bytes, at: int) -> int:
    while 0 < at < len(raw) and raw[at] & 0xC0 == 0x80:
        at -= 1
    return at


def common_cut(raw: bytes, left: np.ndarray, right: np.ndarray, low: int, high: int, pairs: frozenset[str]) -> int:
    """A byte between ``low`` and ``high`` where the token starts ``left`` of one chunk may go over to ``right`` of the next; 0 if none.

    Candidates are stable cuts that start a token in both encodings. The two are compared from each candidate to the
    last one before the end of the left chunk; the earliest from which on they agree is taken. One candidate alone
    compares nothing, so it does not count.
    """

    def place(starts: np.ndarray, at: int) -> int:
        k = int(np.searchsorted(starts, at))
        return k if k < len(starts) and starts[k] <= at + 1 else -1

    # a token at the very end of a chunk may be a torn one, so the last bytes are no place to splice
    stable = [at for at in range(low + 1, high - 8) if _stable(raw, at, pairs)]
    both = [(at, i, j) for at in stable if (i := place(left, at)) >= 0 and (j := place(right, at)) >= 0]
    if len(both) < 2:
        return 0
    _, i, j = both[-1]
    cut = 0
    for at, k, m in reversed(both[:-1]):
        if i - k != j - m or (left[k:i] != right[m:j]).any():
            break
        cut, i, j = at, k, m
    return cut


def count_tokens(text: str, name: str = MODEL, chunk: int = CHUNK_BYTES, overlap: int = OVERLAP_BYTES) -> int:
    """The number of tokens of ``text`` as the model library gives them for the whole.

    A text over ``chunk`` bytes is encoded in chunks, with the byte offset of every token. A chunk begins ``overlap``
    bytes before the end of the one before it, so both encode the overlap, and they are spliced at a stable cut from
    which on their tokens agree. Where they do not, the overlap doubles, up to the whole left chunk; then the left
    chunk itself doubles.
    """
    m = model(name)
    raw = text.encode()
    if len(raw) <= chunk:
        return len(m.encode(text))
    pairs = joinable_pairs(name)

    def starts(low: int, high: int) -> np.ndarray:
        """Offsets in the whole text at which the tokens of raw[low:high] start."""
        return np.array([p.begin for p in m.encode(raw[low:high].decode(), return_type="proto").pieces], np.int64) + low

    # tokens of the chunk [low, high) count from the byte ``begun``
    total, low, begun, high = 0, 0, 0, _char_start(raw, chunk)
    left = starts(low, high)
    while high < len(raw):
        width, cut = overlap, 0
        while not cut:
            start = _char_start(raw, max(high - width, low))
            end = _char_start(raw, min(max(start + chunk, high + 1), len(raw)))
            if start <= low or end <= high:
                break
            right = starts(start, end)
            cut = common_cut(raw, left, right, max(start, begun), high, pairs)
            width *= 2
        if cut:
            total += int(np.searchsorted(left, cut) - np.searchsorted(left, begun))
            low, begun, high, left = start, cut, end, right
        else:
            high = _char_start(raw, min(low + 2 * (high - low), len(raw)))
            left = starts(low, high)
    return total + len(left) - int(np.searchsorted(left, begun))


def token_counts(docs: DataFrame, name: str = MODEL, limit: int = TOKEN_LIMIT, chunk: int = CHUNK_BYTES, overlap: int = OVERLAP_BYTES) -> DataFrame:
    """doc_id, UTF-8 bytes, tokens and whether they are over ``limit``, of every row; nothing is shuffled.

    A null text is empty: no bytes and no tokens. Repeated rows are counted each, an empty table gives no rows. Only
    ``doc_id`` and ``text`` are read, so other columns cannot clash.
    """

    def work(batch: pa.RecordBatch) -> dict:
        texts = [t or "" for t in batch.column("text").to_pylist()]
        counts = np.zeros(len(texts), np.int64)
        size = np.array([len(t.encode()) for t in texts], np.int64)
        short = np.flatnonzero(size <= chunk).tolist()
        for k in range(0, len(short), 256):
            some = short[k : k + 256]
            counts[some] = [len(x) for x in model(name).encode([texts[i] for i in some], num_threads=1)]
        for i in np.setdiff1d(np.arange(len(texts)), short):
            counts[i] = count_tokens(texts[i], name, chunk, overlap)
        return {"doc_id": batch.column("doc_id"), "n_bytes": size, "n_tokens": counts, "over_limit": counts > limit}

    return map_rows(docs.select(F.col("doc_id").cast("long"), "text"), work, "doc_id long, n_bytes long, n_tokens long, over_limit boolean")
