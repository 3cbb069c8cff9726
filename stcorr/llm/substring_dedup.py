"""Removal of byte strings that also stand in an earlier document, by Burrows-Wheeler transforms of candidate stretches.

Every ``MATCH``-byte string has an anchor: its ``GRAM``-byte substring of least hash (the first of equals). Equal
strings have equal anchors, so only anchors in two or more documents matter. Stretches of text whose strings share such
an anchor are brought together by its hash; collection transforms of bounded size are built over them column by
column, and suffixes with a common prefix of ``MATCH`` bytes are one string. Its least document keeps it.

Steps, each a map over text that was dealt once by document, with small rows in between:
1. equal texts: the least id stands for all; a later copy of ``MATCH`` bytes or more goes as a whole;
2. anchors of the standing texts, packed by hash range: which are in two texts;
3. stretches at those anchors; of equal ones in a batch only the earliest document's is sent;
4. transforms: for each string the least document, for each place of it whether that is an earlier one;
5. spans by document, what is left, and its hash.
"""

from __future__ import annotations

import hashlib
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from stcorr.llm.collection_bwt import CollectionBwt
from stcorr.llm.common import files_for, stored
from stcorr.llm.textarrays import flat, map_rows, mix, powers, slices, trimmed

MATCH, GRAM = 50, 24
#: Anchors that a task gathers before it sends them; text bytes per hash range and per task with transforms.
ANCHORS_HELD, RANGE_BYTES, TASK_BYTES = 4_000_000, 16 << 20, 24 << 20
#: Symbols of one transform. A single anchor's stretches stay together up to ``SPLIT_SYMBOLS``; more are transformed in
#: parts, each with all copies of its strings.
TRANSFORM_SYMBOLS, SPLIT_SYMBOLS = 1 << 17, 1 << 20
#: Documents that share an anchor beyond which its strings are dealt to all tasks; the sample that tells; most such anchors.
HOT_DOCUMENTS, HOT_SAMPLE, HOT_LISTED = 1 << 18, 64, 1 << 20
#: A text with more copies than one in so many rows is heavy: its rows are dealt to ``SALTS`` tasks.
HEAVY_SHARE, HEAVY_LEAST, SALTS = 1024, 256, 64
#: Order of a document without an id: after all others.
NO_ID = (1 << 63) - 1


def anchor_runs(data: np.ndarray, offsets: np.ndarray, match: int = MATCH, gram: int = GRAM) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Row, first start, last start and anchor hash of every run of up to ``match - gram + 1`` strings with one anchor hash."""
    n = len(data) - match + 1
    if n <= 0:
        return tuple(np.zeros(0, t) for t in (np.int64, np.int64, np.int64, np.uint64))
    up, down = powers(len(data) + 1)
    total = np.zeros(len(data) + 1, np.uint64)
    np.cumsum((data.astype(np.uint64) + np.uint64(1)) * up[: len(data)], out=total[1:])
    least = mix((total[gram:] - total[:-gram]) * down[: len(data) - gram + 1])
    window, span = match - gram + 1, 1
    while span * 2 <= window:
        least = np.minimum(least[:-span], least[span:])
        span *= 2
    least = np.minimum(least[:n], least[window - span : window - span + n])
    row = np.repeat(np.arange(len(offsets) - 1), np.diff(offsets))
    inside = row[:n] == row[match - 1 :]
    change = np.concatenate([[True], (least[1:] != least[:-1]) | (row[1:n] != row[: n - 1])])
    head = np.flatnonzero(change)
    tail = np.concatenate([head[1:], [n]]) - 1
    good = inside[head]  # strings of one row are valid up to its last match - 1 bytes
    head, tail = head[good], tail[good]
    tail = np.minimum(tail, offsets[row[head] + 1] - match)
    # in periodic text one hash is least over and over: a run is cut so that no stretch is longer than around one anchor
    pieces = (tail - head) // window + 1
    of = np.repeat(np.arange(len(head)), pieces)
    first = head[of] + (np.arange(len(of)) - np.repeat(np.cumsum(pieces) - pieces, pieces)) * window
    last = np.minimum(first + window - 1, tail[of])
    base = offsets[row[first]]
    return row[first], first - base, last - base, least[first]


def _table(batch: pa.RecordBatch) -> Iterator[tuple[int, int, np.ndarray, np.ndarray]]:
    data, offs = flat(batch.column("text"))
    for low, high in slices(offs):
        yield low, high, data[offs[low] : offs[high]], offs[low : high + 1] - offs[low]


def _anchors(ranges: int) -> Callable:
    """Packs the distinct (anchor, document) pairs of a task: one row per hash range, 32 bits of hash and a document number each.

    Anchors that two documents of the task share are known to be shared: their documents' rows go, by document, to
    any range to be handed on (kind 1), and one entry tells the anchor's own range (kind 2). So no range gets more
    than one entry of an anchor from a task.
    """

    def send(keys: np.ndarray, docs: np.ndarray, hashes: np.ndarray) -> Iterator[pa.RecordBatch]:
        order = np.lexsort((docs, hashes))
        hashes, docs = hashes[order], docs[order]
        new = np.concatenate([[True], (hashes[1:] != hashes[:-1]) | (docs[1:] != docs[:-1])])
        hashes, docs = hashes[new], docs[new]
        head = np.concatenate([[True], hashes[1:] != hashes[:-1]])
        group = np.cumsum(head) - 1
        shared = (np.bincount(group) > 1)[group]
        own = ((hashes >> np.uint64(32)) % np.uint64(ranges)).astype(np.int64)
        rest = (hashes & np.uint64(0xFFFFFFFF)).astype(np.uint32)
        spread = (mix(keys.view(np.uint64)) % np.uint64(ranges)).astype(np.int64)
        out: dict[str, list] = {"part": [], "kind": [], "hashes": [], "docs": []}
        for kind, take, to in ((0, ~shared, own), (1, shared, spread[docs]), (2, shared & head, own)):
            h, d, to = rest[take], docs[take], to[take]
            by = np.lexsort((d, to)) if kind == 1 else np.argsort(to, kind="stable")
            h, d, to = h[by], d[by], to[by]
            edge = np.searchsorted(to, np.arange(ranges + 1))
            for p in np.flatnonzero(np.diff(edge)):
                a, b = edge[p], edge[p + 1]
                out["part"].append(int(p))
                out["kind"].append(kind)
                out["hashes"].append(h[a:b].tobytes())
                out["docs"].append(keys[d[a:b]].astype(np.int64).tobytes() if kind < 2 else b"")
        yield pa.RecordBatch.from_pydict(out, schema=pa.schema([("part", pa.int32()), ("kind", pa.int32()), ("hashes", pa.binary()), ("docs", pa.binary())]))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        keys, docs, hashes, held, known = [], [], [], 0, 0
        for batch in batches:
            own = batch.column("key").to_numpy()
            for low, _, data, offs in _table(batch):
                row, _, _, h = anchor_runs(data, offs)
                docs.append(row + low + known)
                hashes.append(h)
                held += len(h)
            keys.append(own)
            known += len(own)
            if held >= ANCHORS_HELD:
                yield from send(np.concatenate(keys), np.concatenate(docs), np.concatenate(hashes))
                keys, docs, hashes, held, known = [], [], [], 0, 0
        if held:
            yield from send(np.concatenate(keys), np.concatenate(docs), np.concatenate(hashes))

    return lambda batches: trimmed(run(batches))


def _shared(ranges: int) -> Callable:
    """For one or more whole hash ranges: the anchors (32 bits) that are in two documents, with those documents.

    Packed like what comes in: a row per range of documents (``part`` by the key) and task, not one per document.
    """
    schema = pa.schema([("part", pa.int32()), ("docs", pa.binary()), ("hashes", pa.binary())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: dict[int, list] = {}
        for batch in batches:
            known = batch.filter(pc.equal(batch.column("kind"), 1))  # dealt by document already
            if known.num_rows:
                yield pa.RecordBatch.from_arrays([known.column(f.name) for f in schema], schema=schema)
            rest = batch.filter(pc.not_equal(batch.column("kind"), 1))
            for part, kind, hashes, docs in zip(*(rest.column(c).to_pylist() for c in ("part", "kind", "hashes", "docs")), strict=True):
                held.setdefault(part, []).append((np.frombuffer(hashes, np.uint32), np.frombuffer(docs, np.int64) if kind == 0 else None))
        keys, found = [np.zeros(0, np.int64)], [np.zeros(0, np.uint32)]
        for entries in held.values():
            h = np.sort(np.concatenate([x for x, _ in entries]))
            twice = np.unique(h[1:][h[1:] == h[:-1]])
            told = np.unique(np.concatenate([*(x for x, d in entries if d is None), np.zeros(0, np.uint32)]))
            both = np.union1d(twice, told)
            for x, d in entries:
                if d is not None and len(both):
                    good = both[np.minimum(np.searchsorted(both, x), len(both) - 1)] == x
                    keys.append(d[good])
                    found.append(x[good])
        docs, hashes = np.concatenate(keys), np.concatenate(found)
        to = (mix(docs.view(np.uint64)) % np.uint64(ranges)).astype(np.int64)
        order = np.argsort(to, kind="stable")
        docs, hashes = docs[order], hashes[order]
        edge = np.searchsorted(to[order], np.arange(ranges + 1))
        some = np.flatnonzero(np.diff(edge)).tolist()
        if some:
            yield pa.RecordBatch.from_pydict({"part": some, "docs": [docs[edge[p] : edge[p + 1]].tobytes() for p in some], "hashes": [hashes[edge[p] : edge[p + 1]].tobytes() for p in some]}, schema=schema)

    return lambda batches: trimmed(run(batches))


def _by_document(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """The shared anchors of each document in one row; a task gets all packed rows of its ranges of documents."""
    keys, found = [np.zeros(0, np.int64)], [np.zeros(0, np.uint32)]
    for batch in batches:
        keys += [np.frombuffer(x, np.int64) for x in batch.column("docs").to_pylist()]
        found += [np.frombuffer(x, np.uint32) for x in batch.column("hashes").to_pylist()]
    docs, hashes = np.concatenate(keys), np.concatenate(found)
    order = np.argsort(docs, kind="stable")
    docs, hashes = docs[order], hashes[order]
    head = np.flatnonzero(np.concatenate([[True], docs[1:] != docs[:-1]])) if len(docs) else np.zeros(0, int)
    edge = np.append(head, len(docs))
    for k in range(0, len(head), 4096):
        rows = range(k, min(k + 4096, len(head)))
        yield pa.RecordBatch.from_pydict({"key": docs[head[rows.start : rows.stop]], "hashes": [hashes[edge[i] : edge[i + 1]].tobytes() for i in rows]}, schema=pa.schema([("key", pa.int64()), ("hashes", pa.binary())]))


def hot_anchors(rows: DataFrame, n: int, most: int = HOT_DOCUMENTS) -> np.ndarray:
    """Anchors that probably stand in more than ``most`` of the ``n`` texts (``ord``, ``text``), from one in ``HOT_SAMPLE`` of them.

    They only decide how stretches are dealt to tasks, never what is found, so an estimate is enough. There are at most
    anchors / ``most`` of them; the list is cut at ``HOT_LISTED``. Without more than ``most`` texts there are none.
    """
    if n <= most:
        return np.zeros(0, np.int64)

    def work(batch: pa.RecordBatch) -> dict:
        found = []
        for _, _, data, offs in _table(batch):
            row, _, _, h = anchor_runs(data, offs)
            order = np.lexsort((h, row))
            new = np.concatenate([[True], (row[order][1:] != row[order][:-1]) | (h[order][1:] != h[order][:-1])]) if len(h) else np.zeros(0, bool)
            found.append(h[order][new])
        values, counts = np.unique(np.concatenate(found), return_counts=True)
        return {"anchor": values.view(np.int64), "n": counts.astype(np.int64)}

    some = rows.where(F.pmod(F.xxhash64("ord", F.lit(11)), F.lit(HOT_SAMPLE)) == 0) if n > HOT_SAMPLE * 100 else rows
    scale = HOT_SAMPLE if n > HOT_SAMPLE * 100 else 1
    counted = map_rows(some.select("text"), work, "anchor long, n long").groupBy("anchor").agg(F.sum("n").alias("n"))
    hot = counted.where(F.col("n") * scale > most).orderBy(F.desc("n"), "anchor").limit(HOT_LISTED)
    return np.sort(np.array([r["anchor"] for r in hot.select("anchor").collect()], np.int64))


def _stretches(batches: Iterator[pa.RecordBatch], hot: np.ndarray) -> Iterator[pa.RecordBatch]:
    """Stretches of text at shared anchors: anchor, bytes, document, its order, place.

    Where a batch has equal stretches of several documents, all strings of the later ones are repeats already: they go
    on as finished spans (null bytes, length in ``ord``) under a spread-out anchor, so a passage that very many documents
    share costs one stretch per batch. At a hot anchor every string of the others is a stretch of its own and dealt by
    its own hash, so no task gets all of the anchor's. A stretch that a document repeats is sent once with all its places
    (64-bit each).
    """
    schema = pa.schema([("anchor", pa.int64()), ("stretch", pa.binary()), ("key", pa.int64()), ("ord", pa.int64()), ("places", pa.binary())])
    for batch in batches:
        keys, order = batch.column("key").to_numpy(), batch.column("ord").to_numpy()
        wanted = batch.column("hashes")
        for low, high, data, offs in _table(batch):
            row, first, last, h = anchor_runs(data, offs)
            lists = [np.frombuffer(x, np.uint32) for x in wanted.slice(low, high - low).to_pylist()]
            owner = np.repeat(np.arange(high - low), [len(x) for x in lists]).astype(np.uint64)
            have = np.sort((owner << np.uint64(32)) | np.concatenate([*lists, np.zeros(0, np.uint32)]).astype(np.uint64))
            ask = (row.astype(np.uint64) << np.uint64(32)) | (h & np.uint64(0xFFFFFFFF))
            at = np.minimum(np.searchsorted(have, ask), max(len(have) - 1, 0))
            good = np.flatnonzero(have[at] == ask) if len(have) else np.zeros(0, np.int64)
            if not len(good):
                continue
            row, first, size, h = row[good], first[good], (last - first)[good] + MATCH, h[good].view(np.int64)
            text, start = data.tobytes(), offs[row] + first
            who, when = keys[low + row], order[low + row]
            parts = [text[a : a + n] for a, n in zip(start.tolist(), size.tolist(), strict=True)]
            least: dict[bytes, int] = {}
            later, again = np.zeros(len(parts), bool), np.zeros(len(parts), bool)
            more: dict[int, list[int]] = {}
            orders, rows, places = when.tolist(), row.tolist(), first.tolist()
            for i, s in enumerate(parts):
                j = least.setdefault(s, i)
                if j == i:
                    continue
                if rows[i] == rows[j]:
                    again[i] = True
                    more.setdefault(j, [places[j]]).append(places[i])
                elif orders[i] > orders[j]:
                    later[i] = True
                elif orders[i] < orders[j]:
                    later[j] = True
                    least[s] = i
            at = [np.array(more.get(i, [p]), np.int64) for i, p in enumerate(places)]
            split = np.isin(h, hot) & ~later if len(hot) else np.zeros(len(h), bool)
            whole = np.flatnonzero(~again & ~split)
            spread = mix(who.view(np.uint64)).view(np.int64)
            anchor, owner, last_ = np.where(later, spread, h)[whole].tolist(), who[whole].tolist(), np.where(later, size, when)[whole].tolist()
            sent, packed = [None if later[i] else parts[i] for i in whole], [at[i].tobytes() for i in whole]
            for i in np.flatnonzero(split & ~again).tolist():
                for k in range(len(parts[i]) - MATCH + 1):
                    string = parts[i][k : k + MATCH]
                    anchor.append(int.from_bytes(hashlib.blake2b(string, digest_size=8).digest(), "little", signed=True))
                    sent.append(string)
                    owner.append(int(who[i]))
                    last_.append(int(when[i]))
                    packed.append((at[i] + k).tobytes())
            yield pa.RecordBatch.from_pydict({"anchor": anchor, "stretch": sent, "key": owner, "ord": last_, "places": packed}, schema=schema)


def _unpacked(places: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
    """All places, and for each the number of its row."""
    return np.frombuffer(b"".join(places), np.int64), np.repeat(np.arange(len(places)), [len(x) // 8 for x in places])


def _earliest_in_one(stretches: list[bytes], least: np.ndarray) -> np.ndarray:
    """``earliest`` by one transform."""
    bwt = CollectionBwt(stretches, MATCH)
    whole = bwt.length >= MATCH
    classes = bwt.prefix_classes(MATCH)[whole]
    string, start = bwt.string[whole].astype(np.int64), (bwt.size[bwt.string] - bwt.length)[whole]
    head = np.flatnonzero(np.concatenate([[True], classes[1:] != classes[:-1]]))
    low = np.repeat(np.minimum.reduceat(least[string], head), np.diff(np.append(head, len(classes))))
    # every stretch has len - MATCH + 1 strings in a row
    first = np.concatenate([[0], np.cumsum(bwt.size - MATCH + 1)])
    out = np.empty(len(low), np.int64)
    out[first[string] + start] = low
    return out


def earliest(stretches: list[bytes], least: np.ndarray, most: int = SPLIT_SYMBOLS) -> np.ndarray:
    """For every ``MATCH``-byte string of distinct stretches, in a row, the least of ``least`` over stretches that have it.

    More than ``most`` symbols are transformed in parts: strings are dealt by their hash, so all copies of a string are
    in one part, and no transform is larger than ``TRANSFORM_SYMBOLS`` by much.
    """
    if sum(map(len, stretches)) <= most:
        return _earliest_in_one(stretches, least)
    text = b"".join(stretches)
    size = np.array([len(s) for s in stretches], np.int64)
    owner = np.repeat(np.arange(len(size)), size - MATCH + 1)
    count = np.cumsum(size - MATCH + 1)
    start = np.arange(count[-1]) + np.repeat(np.cumsum(size) - size - (count - (size - MATCH + 1)), size - MATCH + 1)
    up, down = powers(len(text) + 1)
    total = np.zeros(len(text) + 1, np.uint64)
    np.cumsum((np.frombuffer(text, np.uint8).astype(np.uint64) + np.uint64(1)) * up[: len(text)], out=total[1:])
    parts = -(-len(start) * MATCH // TRANSFORM_SYMBOLS)
    part = (mix((total[start + MATCH] - total[start]) * down[start]) % np.uint64(parts)).astype(np.int64)
    by = np.argsort(part, kind="stable")
    edge = np.searchsorted(part[by], np.arange(parts + 1))
    out = np.empty(len(start), np.int64)
    for a, b in zip(edge[:-1], edge[1:], strict=True):
        own = by[a:b]
        number: dict[bytes, int] = {}
        of = np.array([number.setdefault(text[p : p + MATCH], len(number)) for p in start[own].tolist()], np.int64)
        low = np.full(len(number), NO_ID, np.int64)
        np.minimum.at(low, of, least[owner[own]])
        if len(number):
            out[own] = _earliest_in_one(list(number), low)[of]
    return out


def repeated_spans(stretches: list[bytes], key: np.ndarray, order: np.ndarray, places: list[bytes], most: int = SPLIT_SYMBOLS) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Key, start and end of every run of bytes under strings that an earlier document has, among these stretches.

    ``key``, ``order`` and ``places`` tell for each stretch whose it is and where; equal stretches are transformed once.
    """
    number: dict[bytes, int] = {}
    of = np.array([number.setdefault(s, len(number)) for s in stretches], np.int64)
    least = np.full(len(number), NO_ID, np.int64)
    np.minimum.at(least, of, order)
    by_start = earliest(list(number), least, most)
    count = np.array([len(s) for s in number], np.int64) - MATCH + 1
    first = np.concatenate([[0], np.cumsum(count)])
    # every place of every stretch
    place, row = _unpacked(places)
    of, key, order = of[row], key[row], order[row]
    n = count[of]
    occurrence = np.repeat(np.arange(len(of)), n)
    inner = np.arange(n.sum()) - np.repeat(np.cumsum(n) - n, n)
    hit = by_start[first[of[occurrence]] + inner] < order[occurrence]
    occurrence, inner = occurrence[hit], inner[hit]
    if not len(inner):
        return key[:0], place[:0], place[:0]
    head = np.flatnonzero(np.concatenate([[True], (occurrence[1:] != occurrence[:-1]) | (inner[1:] != inner[:-1] + 1)]))
    tail = np.append(head[1:], len(inner)) - 1
    own = occurrence[head]
    return key[own], place[own] + inner[head], place[own] + inner[tail] + MATCH


def _transforms(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Rows sorted by anchor, in transforms of bounded size that hold all stretches of each of their anchors."""
    held: list[pa.RecordBatch] = []
    symbols, last = 0, None

    def out(key: np.ndarray, start: np.ndarray, end: np.ndarray) -> pa.RecordBatch:
        return pa.RecordBatch.from_arrays([pa.array(x, pa.int64()) for x in (key, start << 32 | end)], names=["key", "span"])

    def build() -> pa.RecordBatch:
        t = pa.Table.from_batches(held)
        return out(*repeated_spans(t.column("stretch").to_pylist(), t.column("key").to_numpy(), t.column("ord").to_numpy(), t.column("places").to_pylist()))

    for batch in batches:
        done = pc.is_null(batch.column("stretch"))
        ready = batch.filter(done)
        if ready.num_rows:
            place, row = _unpacked(ready.column("places").to_pylist())
            yield out(ready.column("key").to_numpy()[row], place, place + ready.column("ord").to_numpy()[row])
        batch = batch.filter(pc.invert(done))
        if not batch.num_rows:
            continue
        anchor = batch.column("anchor").to_numpy()
        total = np.cumsum(pc.binary_length(batch.column("stretch")).to_numpy().astype(np.int64))
        edge = np.concatenate([[0] if last is None or anchor[0] != last else np.zeros(0, np.int64), np.flatnonzero(anchor[1:] != anchor[:-1]) + 1]).astype(np.int64)
        low = 0
        for e in edge:  # an anchor begins: a place to cut
            here = symbols + int((total[e - 1] if e else 0) - (total[low - 1] if low else 0))
            if here >= TRANSFORM_SYMBOLS:
                if e > low:
                    held.append(batch.slice(low, e - low))
                yield build()
                held, symbols, low = [], 0, int(e)
        if low < batch.num_rows:
            held.append(batch.slice(low))
            symbols += int(total[-1] - (total[low - 1] if low else 0))
        last = anchor[-1]
    if held:
        yield build()


def _cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """What is left of each text without its spans."""
    for batch in batches:
        out: dict[str, list] = {"key": batch.column("key").to_pylist(), "n_removed": [], "n_spans": [], "kept_sha256": []}
        data, offs = flat(batch.column("text"))
        for i, spans in enumerate(batch.column("spans").to_pylist()):
            x = np.sort(np.array(spans, np.int64))
            start, end = x >> 32, x & 0xFFFFFFFF
            reach = np.maximum.accumulate(end)
            head = np.flatnonzero(np.concatenate([[True], start[1:] > reach[:-1]]))
            a, b = start[head], reach[np.append(head[1:], len(x)) - 1]
            own = data[offs[i] : offs[i + 1]]
            kept = [own[p:q].tobytes() for p, q in zip(np.concatenate([[0], b]), np.append(a, len(own)), strict=True)]
            out["n_removed"].append(int((b - a).sum()))
            out["n_spans"].append(len(a))
            out["kept_sha256"].append(hashlib.sha256(b"".join(kept)).hexdigest())
        yield pa.RecordBatch.from_pydict(out, schema=pa.schema([("key", pa.int64()), ("n_removed", pa.int64()), ("n_spans", pa.int64()), ("kept_sha256", pa.string())]))


def remove_repeats(docs: DataFrame, hot_documents: int = HOT_DOCUMENTS) -> DataFrame:
    """doc_id, n_bytes, n_removed, n_spans and kept_sha256 of every row of ``docs``.

    A null text is empty; texts shorter than ``MATCH`` bytes lose nothing. A row with a null id counts as later than all
    ids, and rows with null ids do not count as earlier than each other. Rows with one id do not count as earlier
    than each other either, so repeated rows get equal results. An empty table gives no rows. Only doc_id and text are
    read, so other columns cannot clash.
    """
    text = F.coalesce(F.col("text"), F.lit(""))
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce(F.col("doc_id").cast("long"), F.lit(NO_ID)).alias("ord"), text.alias("text"))
    narrow = rows.select("doc_id", "ord", F.octet_length("text").cast("long").alias("n_bytes"), F.sha2("text", 256).alias("sha"))
    # the id names a row, and so a standing text, if no id repeats or is missing; reads ids only
    named = rows.agg(F.count("*").alias("n"), F.countDistinct("ord").alias("ids"), F.max("ord").alias("top")).first()
    plain = named["n"] == named["ids"] and (named["top"] or 0) < NO_ID
    classes = narrow.groupBy("sha").agg(F.min("ord").alias("ord"), F.max("n_bytes").alias("n_bytes"), F.count("*").alias("copies"))
    # texts with so many copies that one task should not get all of them: fewer than HEAVY_SHARE
    heavy = F.when(F.col("copies") > max(HEAVY_LEAST, named["n"] // HEAVY_SHARE), F.col("sha"))
    facts = classes.agg(F.count("*").alias("n"), F.sum("n_bytes").alias("bytes"), F.collect_list(heavy).alias("heavy")).first()
    key = (lambda sha: F.col("ord")) if plain else (lambda sha: F.xxhash64("ord", sha))
    ranges, tasks = (max(8, -(-int(facts["bytes"] or 0) // size)) for size in (RANGE_BYTES, TASK_BYTES))
    standing = classes.where(F.col("n_bytes") >= MATCH).select(key("sha").alias("key"), "ord")
    # in the plain case a later copy has another key, so the join alone leaves it out
    texts = rows.select(key(F.sha2("text", 256)).alias("key"), "text").where(F.octet_length("text") >= MATCH).join(standing, "key")
    if not plain:
        texts = texts.dropDuplicates(["key"])

    hot = hot_anchors(rows, int(facts["n"]), hot_documents)

    packed = texts.select("key", "text").mapInArrow(_anchors(ranges), "part int, kind int, hashes binary, docs binary")
    shared = packed.repartition(ranges, "part").mapInArrow(_shared(ranges), "part int, docs binary, hashes binary")
    shared = shared.repartition(ranges, "part").mapInArrow(lambda batches: trimmed(_by_document(batches)), "key long, hashes binary")
    found = texts.join(shared, "key").select("key", "ord", "text", "hashes").mapInArrow(lambda batches: trimmed(_stretches(batches, hot)), "anchor long, stretch binary, key long, ord long, places binary")
    spans = found.repartition(tasks, "anchor").sortWithinPartitions("anchor").mapInArrow(lambda batches: trimmed(_transforms(batches)), "key long, span long")
    spans = spans.groupBy("key").agg(F.collect_list("span").alias("spans"))
    cut = stored(texts.join(spans, "key").select("key", "text", "spans").mapInArrow(lambda batches: trimmed(_cut(batches)), "key long, n_removed long, n_spans long, kept_sha256 string"), files_for(int(facts["n"])))

    # every row meets its class; the rows of a heavy text at one of many copies of it
    is_heavy = F.col("sha").isin(facts["heavy"])
    salt = F.when(is_heavy, F.pmod(F.xxhash64("ord", F.spark_partition_id()), F.lit(SALTS)).cast("int")).otherwise(0)
    salts = F.explode(F.sequence(F.lit(0), F.when(is_heavy, SALTS - 1).otherwise(0)))
    least = classes.select("sha", F.col("ord").alias("_least"), salts.alias("_salt"))
    judged = narrow.withColumn("_salt", salt).join(least, ["sha", "_salt"]).withColumn("key", key("sha")).join(cut, "key", "left")
    copy = (F.col("ord") > F.col("_least")) & (F.col("n_bytes") >= MATCH)
    return judged.select(
        "doc_id",
        "n_bytes",
        F.when(copy, F.col("n_bytes")).otherwise(F.coalesce("n_removed", F.lit(0))).cast("long").alias("n_removed"),
        F.when(copy, F.lit(1)).otherwise(F.coalesce("n_spans", F.lit(0))).cast("long").alias("n_spans"),
        F.when(copy, F.sha2(F.lit(""), 256)).otherwise(F.coalesce("kept_sha256", "sha")).alias("kept_sha256"),
    )
