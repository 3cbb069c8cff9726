"""Secret scans: three plain patterns, and guess-cost dynamic programming over values in a credential context."""

from __future__ import annotations

import math
import re
from functools import lru_cache

from stcorr import _tokenizer_assets
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from stcorr.llm.textarrays import add_columns, map_rows

#: A public vocabulary whose pieces stand in the order of their ranks.
VOCABULARY = "byte_bpe_multi_50k.tiktoken"

#: In the order in which spans of one start are listed.
KINDS = ("assign", "access", "hex", "guess")


def _either(word: str) -> str:
    return "".join(f"[{c.upper()}{c}]" if c.isalpha() else c for c in word)


_ASSIGN = re.compile(rf"""({"|".join(map(_either, ("password", "passwd", "secret", "token", "api_?key")))})["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""")
_ACCESS = re.compile(r"AKIA[A-Z0-9]+")
_HEX = re.compile(r"[0-9a-f]{24,}")  # a run is maximal, so this is the run rule with its length
#: A value in a credential context: more names and more value characters than the base rule has.
_CONTEXT = re.compile(rf"""(?:{"|".join(map(_either, ("password", "passwd", "passphrase", "pwd", "secret", "token", "api[_-]?key", "credential", "auth[_-]?key", "private[_-]?key", "access[_-]?key")))})s?["']?[\x20\t]*(?::=|=>|[:=])[\x20\t]*["']?([^\s"'<>,;]+)""")

# Words common in passwords and place-holders, most frequent first; the words of ``VOCABULARY`` follow.
GUESS_WORDS = """
password pass secret admin login welcome letmein monkey dragon master hello shadow sunshine princess football baseball
superman batman test user guest root default changeme example sample demo dummy your here value token key none null true
false love iloveyou summer winter spring autumn money freedom whatever trust access database server system manager public
private qwerty hunter flower orange banana purple yellow silver golden black white green house family friend music
computer internet google company office london paris berlin madrid monday friday january march april june july august
""".split()
# Rows of a common keyboard.
KEY_ROWS = ("`1234567890-=", "qwertyuiop[]", "asdfghjkl;'", "zxcvbnm,./")
# Usual letter substitutes.
LEET = {"4": "a", "@": "a", "8": "b", "3": "e", "1": "i", "!": "i", "0": "o", "5": "s", "$": "s", "7": "t", "+": "t"}

_PLACE = {c: (y, x) for y, row in enumerate(KEY_ROWS) for x, c in enumerate(row)}
_SHIFTED = dict(zip('~!@#$%^&*()_+{}:"<>?|', "`1234567890-=[];',./\\", strict=True))
#: Bits for naming the kind of each segment after the first.
SEGMENT_BITS = 1.5
#: A value that takes at least this many bits to guess is reported.
MIN_BITS = 40.0
MIN_LENGTH = 6
#: Periods of a repeat; how often its period may stand, beside the longest repeat that ends at a place.
MOST_PERIOD, MOST_TIMES = 8, 8


@lru_cache(maxsize=2)
def guess_ranks(vocabulary: str = VOCABULARY) -> dict[str, int]:
    """The rank of every word that a guesser tries: the fixed words first, then whole words of a public vocabulary.

    A piece of three or more lower-case letters that begins with a blank is a word; its place among those is its rank.
    """
    from stcorr.llm.byte_bpe import ranks

    pieces = sorted(ranks(vocabulary).items(), key=lambda x: x[1])
    words = [w for p, _ in pieces if p[:1] == b" " and (w := p[1:].decode("utf-8", "replace")).isalpha() and w.islower() and len(w) > 2]
    return {w: i + 1 for i, w in reversed(list(enumerate([*GUESS_WORDS, *words])))}


@lru_cache(maxsize=2)
def _beginnings(vocabulary: str) -> frozenset[str]:
    """All beginnings of words, by which a search for words ends early."""
    return frozenset(w[:k] for w in guess_ranks(vocabulary) for k in range(1, len(w) + 1))


def _alphabet_bits(c: str) -> float:
    """Bits to guess one character when nothing but its class is known."""
    if c.isdigit():
        return math.log2(10)
    if "a" <= c <= "z" or "A" <= c <= "Z":
        return math.log2(26)
    return math.log2(33) if c < "\x80" else math.log2(100)


def _near(a: str, b: str) -> bool:
    """Whether two keys touch on the keyboard (shift ignored)."""
    p, q = (_PLACE.get(_SHIFTED.get(c, c.lower())) for c in (a, b))
    return p is not None and q is not None and p != q and abs(p[0] - q[0]) <= 1 and abs(p[1] - q[1]) <= 1


def _word_segments(v: str, vocabulary: str = VOCABULARY):
    """Words as they stand, in any case, and with letter substitutes."""
    rank, begins = guess_ranks(vocabulary), _beginnings(vocabulary)
    # a letter whose small form is longer than itself stands for no letter of a word
    low = "".join(x if len(x := c.lower()) == 1 else "\0" for c in v)
    plain = "".join(LEET.get(c, c) for c in low)
    for i in range(len(v)):
        for forms, extra in ((low, 0.0), (plain, 2.0)):
            for j in range(i + 1, len(v) + 1):
                if (form := forms[i:j]) not in begins:
                    break
                if (r := rank.get(form)) and (not extra or form != low[i:j]):
                    part = v[i:j]
                    case = 0.0 if part == part.lower() else 1.0 if part in (part.upper(), part.capitalize()) else float(sum(c.isupper() for c in part))
                    yield i, j, math.log2(r) + 1 + extra + case


_DATE = re.compile(r"(?=((?:19|20)\d\d(?:([-/._]?)(?:0?[1-9]|1[0-2])\2(?:0[1-9]|[12]\d|3[01]|[1-9]))?|(?:0[1-9]|[12]\d|3[01])([-/._]?)(?:0[1-9]|1[0-2])\3(?:(?:19|20)\d\d|\d\d)))")


def _date_segments(v: str):
    for m in _DATE.finditer(v):
        part = m[1]
        bits = math.log2(120) if len(part) == 4 else math.log2(120 * 365) + (2.0 if not part.isdigit() else 0.0)
        yield m.start(1), m.end(1), bits


def _repeat_segments(v: str):
    """A period of 1 to ``MOST_PERIOD`` characters that stands 2 to ``MOST_TIMES`` times, or as often as it can before a place.

    The period is no repeat itself and costs as much as by brute force; then comes the number of times. A repeat has 3
    or more characters.
    """
    bits = [0.0]
    for c in v:
        bits.append(bits[-1] + _alphabet_bits(c))
    runs = [0] * (MOST_PERIOD + 1)  # by period: characters before j in a row that equal the one a period earlier
    for j in range(2, len(v) + 1):
        c = v[j - 1]
        for period in range(1, min(MOST_PERIOD, j - 1) + 1):
            if v[j - 1 - period] != c:
                runs[period] = 0
                continue
            runs[period] += 1
            most = runs[period] // period + 1
            if most < 2 or most * period < 3 or any(period % d == 0 and runs[d] >= period - d for d in range(1, period)):
                continue
            for times in range(2, min(most, MOST_TIMES) + 1):
                if times * period > 2:
                    yield j - times * period, j, bits[j - period] - bits[j - 2 * period] + math.log2(times)
            if most > MOST_TIMES:
                yield j - most * period, j, bits[j - period] - bits[j - 2 * period] + math.log2(most)


def _in_row(a: str, b: str) -> bool:
    """Whether two characters are neighbouring code points, as in abc or 321."""
    return abs(ord(a) - ord(b)) == 1 and a.isalnum() and b.isalnum()


#: Walks of three or more characters: whether a character may follow another, bits of the first one, bits of each more.
WALKS = ((_near, math.log2(47), 0.7 * math.log2(3)), (_in_row, math.log2(36), 0.14))


def guess_bits(value: str, vocabulary: str = VOCABULARY) -> float:
    """Least total bits over all ways to cut ``value`` into words, dates, repeats, walks and brute-force spans.

    Every segment has a cost, each after the first also ``SEGMENT_BITS``; neighbouring brute-force characters are one
    segment. Words, dates and repeats are those of the ``_segments`` functions; every part of a walk that has three or
    more characters is a walk. The cut is found by dynamic programming over end positions, in time linear in the
    length: a walk is carried on from place to place, all other segments but the longest repeats are of bounded length.
    An empty value costs nothing.
    """
    n = len(value)
    ends: list[list[tuple[int, float]]] = [[] for _ in range(n + 1)]
    for segments in (lambda v: _word_segments(v, vocabulary), _date_segments, _repeat_segments):
        for i, j, bits in segments(value):
            ends[j].append((i, bits))
    closed = [0.0] + [math.inf] * n  # the best cut that ends here with a named segment
    brute = [0.0] + [math.inf] * n  # the best one that ends in a brute-force span
    walks = [(math.inf, math.inf, math.inf)] * len(WALKS)  # those that end in a walk of one, two, and three or more characters
    for j in range(1, n + 1):
        one, fresh = _alphabet_bits(value[j - 1]), SEGMENT_BITS if j > 1 else 0.0
        brute[j] = one + min(brute[j - 1], closed[j - 1] + fresh)
        for i, bits in ends[j]:
            closed[j] = min(closed[j], min(closed[i], brute[i]) + bits + (SEGMENT_BITS if i else 0.0))
        for k, (follows, first, more) in enumerate(WALKS):
            step = more if j > 1 and follows(value[j - 2], value[j - 1]) else math.inf
            a, b, c = walks[k]
            walks[k] = (min(closed[j - 1], brute[j - 1]) + first + fresh, a + step, min(b, c) + step)
            closed[j] = min(closed[j], walks[k][2])
    return min(closed[n], brute[n])


def find_spans(text: str | None, min_bits: float = MIN_BITS) -> list[tuple[int, int, str]]:
    """(start, end, kind) in code points, end exclusive, by start, then kind as in ``KINDS``.

    The base kinds are leftmost and non-overlapping each, and drop matches that are too short. A ``guess`` span is
    a value in a credential context whose guess cost reaches ``min_bits``; base spans stay beside it. A null is an
    empty text and has none.
    """
    if not text:
        return []
    found = [(m.start(), m.end(), "assign") for m in _ASSIGN.finditer(text) if len(m[2]) >= 6]
    found += [(m.start(), m.end(), "access") for m in _ACCESS.finditer(text) if m.end() - m.start() >= 20]
    found += [(m.start(), m.end(), "hex") for m in _HEX.finditer(text)]
    for m in _CONTEXT.finditer(text):
        value = m[1].rstrip(".)]}") or m[1]
        if len(value) >= MIN_LENGTH and guess_bits(value) >= min_bits:
            found.append((m.start(1), m.start(1) + len(value), "guess"))
    return sorted(found, key=lambda x: (x[0], KINDS.index(x[2]), x[1]))


def merged(spans: list[tuple[int, int, str]]) -> list[tuple[int, int]]:
    """Spans that overlap or touch as one."""
    out: list[list[int]] = []
    for start, end, _ in spans:
        if out and start <= out[-1][1]:
            out[-1][1] = max(out[-1][1], end)
        else:
            out.append([start, end])
    return [tuple(x) for x in out]


def redact(text: str | None, mask: str = "[SECRET]", min_bits: float = MIN_BITS) -> str | None:
    """The text with every found span replaced; the same object when there is none."""
    if not (spans := merged(find_spans(text, min_bits))):
        return text
    out, at = [], 0
    for start, end in spans:
        out += [text[at:start], mask]
        at = end
    return "".join([*out, text[at:]])


def scan_secrets(docs: DataFrame, min_bits: float = MIN_BITS) -> DataFrame:
    """doc_id and the array of spans of every row; nothing is shuffled.

    Null and empty texts have no spans, repeated rows have equal ones, and an empty table gives no rows. Only doc_id
    and text are read, so other columns cannot clash.
    """

    def work(batch: pa.RecordBatch) -> dict:
        spans = [[{"start": a, "end": b, "kind": k} for a, b, k in find_spans(t, min_bits)] for t in batch.column("text").to_pylist()]
        return {"doc_id": batch.column("doc_id"), "spans": spans}

    return map_rows(docs.select(F.col("doc_id").cast("long"), "text"), work, "doc_id long, spans array<struct<start:int,end:int,kind:string>>")


def redact_secrets(docs: DataFrame, mask: str = "[SECRET]", min_bits: float = MIN_BITS) -> DataFrame:
    """``docs`` with the same columns and rows; secrets in ``text`` are masked and ``n_chars``, if there, follows.

    Null and empty texts stay as they are, repeated rows are masked alike, an empty table stays empty.
    """

    def work(batch: pa.RecordBatch) -> dict:
        return {"text": [redact(t, mask, min_bits) for t in batch.column("text").to_pylist()]}

    out = add_columns(docs, work, "text string")
    if "n_chars" in docs.columns:
        out = out.withColumn("n_chars", F.length("text").cast(docs.schema["n_chars"].dataType))
    return out.select(*docs.columns)
