"""Near duplicates: compressed minimum registers in bands, corrected estimates, exact confirmation, components.

Documents with equal shingle sets form a class. Everything below works on classes, so groups of copies cost one class.
A class is named by a 64-bit hash of the set and checked by a second one: where sets with one name differ in the check,
they are named anew, so that 128 bits decide which sets are equal. A link joins classes with 100 * intersection >= 75 * union.

Registers: a set of n shingles is hashed K times into B = about n / 8 buckets; K * B gives ``REGISTERS`` registers, each
the least value in its bucket, kept as a count of leading zeros and ``MANTISSA`` further bits. Sizes fall into tiers by
powers of two; a set whose partners may be in the next tier is sketched for both. Registers in bands of ``BAND`` make the
band keys. Two sets of similarity s share a band with probability 1 - (1 - s^BAND)^BANDS, 0.9999993 at 0.75.

Inside a group of one band key no pairs are made. First each member is held against one hub; confirmed links join
classes to components. Groups that then lie in one component are done. The rest is compared in blocks of bounded size
by register estimates, skipping classes of one component, and what comes near the threshold is confirmed exactly.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from stcorr.llm.common import bounded, discard, files_for, stored
from stcorr.llm.components import components
from stcorr.llm.textarrays import flat, map_rows, mix, slices, trimmed, window_hashes, word_bounds, word_hashes

SHINGLE = 5
#: Similarity as a ratio of whole numbers: NUMERATOR / DENOMINATOR.
NUMERATOR, DENOMINATOR = 75, 100
BANDS, BAND, MANTISSA = 72, 6, 10
REGISTERS = BANDS * BAND
#: Shingles in a bucket on average, so that hardly any bucket is empty.
FILL = 8
#: Six standard deviations of the estimate at the threshold, sqrt(0.75 * 0.25 / 432) = 0.0208 each.
MARGIN = 0.125
#: Most classes of one group, and sets of one block, that a task holds at once.
GROUP_BLOCK, SET_BLOCK = 512, 128

#: Past every id: stands for a null one.
MAX_ID = (1 << 62)

_SALTS = mix(np.arange(1, REGISTERS + 1, dtype=np.uint64) * np.uint64(0x9E3779B97F4A7C15))
#: Chance that two different minima compress to one register: about one in 2**MANTISSA for each value of the zeros, summed.
COLLISION = 2.0**-MANTISSA * 2 / 3


def shingle_sets(column: pa.Array) -> Iterator[np.ndarray]:
    """The sorted distinct shingle hashes of each text, words in lower case; fewer words are one shingle, none is empty."""
    data, offs = flat(column)
    for low, high in slices(offs):
        part, at = data[offs[low] : offs[high]], offs[low : high + 1] - offs[low]
        starts, ends, first = word_bounds(part, at)
        words = word_hashes(part, starts, ends, lower=True)
        all_ = window_hashes(words, SHINGLE)
        for i in range(high - low):
            a, b = first[i], first[i + 1]
            if b - a >= SHINGLE:
                yield np.unique(all_[a : b - SHINGLE + 1])
            elif b > a:
                yield mix(window_hashes(words[a:b], int(b - a)) + np.uint64(b - a))
            else:
                yield np.zeros(0, np.uint64)


def class_of(shingles: np.ndarray) -> tuple[int, int]:
    """Two independent 64-bit hashes of the whole set, name and check; signed, as Spark has them."""
    out = []
    for k in (0, 3):
        once, twice = mix(shingles + _SALTS[k]), mix(shingles ^ _SALTS[k + 1])
        parts = np.array([once.sum(dtype=np.uint64), np.bitwise_xor.reduce(twice), len(shingles)], np.uint64)
        out.append(int(mix(mix(parts) + _SALTS[k : k + 3]).sum(dtype=np.uint64).view(np.int64)))
    return out[0], out[1]


def tiers(n: int) -> list[int]:
    """The tiers in which a set of n shingles is sketched; any set it may link with shares one."""
    t = n.bit_length() - 1
    return [t, t + 1] if n * DENOMINATOR >= (1 << (t + 1)) * NUMERATOR else [t]


def registers(shingles: np.ndarray, tier: int) -> np.ndarray:
    """Compressed minima: 0 for an empty bucket, else 1 + leading zeros * 2**MANTISSA + mantissa."""
    buckets = min(max(1, (1 << tier) // FILL), REGISTERS)
    times = -(-REGISTERS // buckets)
    h = mix(shingles[None, :] ^ _SALTS[:times, None])
    place = ((h >> np.uint64(32)) * np.uint64(buckets) >> np.uint64(32)) + (np.arange(times, dtype=np.uint64) * np.uint64(buckets))[:, None]
    both = np.sort(((place << np.uint64(50)) | (mix(h) >> np.uint64(14))).ravel())
    slot = (both >> np.uint64(50)).astype(np.int64)
    head = np.flatnonzero(np.concatenate([[True], slot[1:] != slot[:-1]]))
    slot, value = slot[head], both[head] & np.uint64((1 << 50) - 1)
    zeros = 50 - np.frexp(value.astype(np.float64))[1].astype(np.int64)  # value < 2**50 is exact as a double
    shift = 50 - zeros - 1 - MANTISSA  # the mantissa follows the leading one
    mantissa = np.where(shift >= 0, value >> np.maximum(shift, 0).astype(np.uint64), value << np.maximum(-shift, 0).astype(np.uint64)) & np.uint64((1 << MANTISSA) - 1)
    out = np.zeros(times * buckets, np.uint16)
    out[slot] = np.minimum(1 + (zeros << MANTISSA) + mantissa.astype(np.int64), 65535)
    return out[:REGISTERS]


_SPREAD = mix(np.arange(101, 101 + BAND, dtype=np.uint64)) | np.uint64(1)


def band_keys(regs: np.ndarray, tier: int) -> np.ndarray:
    """One key for each band that is not empty; the tier is in the low six bits."""
    rows = regs.reshape(BANDS, BAND).astype(np.uint64)
    keys = mix((rows * _SPREAD).sum(1, dtype=np.uint64) + mix(np.arange(BANDS, dtype=np.uint64) + np.uint64(1000)))
    return ((keys << np.uint64(6)) | np.uint64(tier))[rows.any(1)].view(np.int64)


def estimate(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Similarity from registers (last axis), corrected for minima that differ but compress to one register."""
    used = (a > 0) | (b > 0)
    same = ((a == b) & used).sum(-1) / np.maximum(used.sum(-1), 1)
    return np.clip((same - COLLISION) / (1 - COLLISION), 0, 1)


def _row() -> Column:
    """Names a row by its id and text, so that a row without an id has a name too."""
    return F.xxhash64(F.col("doc_id").cast("long"), F.col("text"))


def sketches(docs: DataFrame) -> DataFrame:
    """doc_id, row, n_shingles, class, check and registers by tier of every row; all but the first three are null for an empty set."""

    def work(batch: pa.RecordBatch) -> dict:
        out: dict[str, list] = {"n_shingles": [], "cls": [], "check": [], "tier": [], "low": [], "high": []}
        for s in shingle_sets(batch.column("text")):
            ts = tiers(len(s)) if len(s) else []
            regs = [registers(s, t).tobytes() for t in ts] + [None, None]
            cls, check = class_of(s) if len(s) else (None, None)
            for name, x in (("n_shingles", len(s)), ("cls", cls), ("check", check), ("tier", ts[0] if ts else None), ("low", regs[0]), ("high", regs[1])):
                out[name].append(x)
        return out | {"doc_id": batch.column("doc_id"), "row": batch.column("row")}

    schema = "doc_id long, row long, n_shingles long, cls long, check long, tier int, low binary, high binary"
    return map_rows(docs.select(F.col("doc_id").cast("long"), "text", _row().alias("row")), work, schema)


def told_apart(sketched: DataFrame, files: int | None = None) -> DataFrame:
    """``sketched`` with a new class for sets that share a class but not the check; stored, until no class is shared.

    One small row per class is shuffled to find out. Two 64-bit names meet by chance only where there are billions of
    sets, so the table is hardly ever written again.
    """
    while True:
        named = sketched.where("cls is not null").groupBy("cls").agg(F.min("check").alias("c0"), F.max("check").alias("c1"))
        shared = stored(named.where("c0 < c1").select("cls", F.lit(True).alias("_shared")), files)
        count = shared.count()
        if not count:
            discard(shared)
            return sketched
        again = sketched.join(_small(shared, count), "cls", "left")
        again = again.withColumn("cls", F.when(F.col("_shared"), F.xxhash64("cls", "check")).otherwise(F.col("cls")))
        sketched = stored(again.select(*sketched.columns))


def band_rows(sketched: DataFrame) -> DataFrame:
    """(key, cls) for every band of every sketch."""

    def work(batch: pa.RecordBatch) -> dict:
        keys, cls = [], []
        for c, t, low, high in zip(*(batch.column(x).to_pylist() for x in ("cls", "tier", "low", "high")), strict=True):
            for step, regs in enumerate((low, high)):
                if regs is not None:
                    k = band_keys(np.frombuffer(regs, np.uint16), t + step)
                    keys.append(k)
                    cls.append(np.full(len(k), c, np.int64))
        return {"key": np.concatenate([*keys, np.zeros(0, np.int64)]), "cls": np.concatenate([*cls, np.zeros(0, np.int64)])}

    return map_rows(sketched.where("cls is not null").select("cls", "tier", "low", "high"), work, "key long, cls long")


def _small(df: DataFrame, rows: int, width: int = 64) -> DataFrame:
    """``df`` with a broadcast hint if its checked size allows it; else the planner joins by a shuffle.

    ``width``: bytes of a row of one or two numbers in a hash table, with its key and slot.
    """
    return F.broadcast(df) if bounded(rows, width) else df


def by_group(keys: list[str], work: Callable[[pa.Table], pa.Table | None]) -> Callable:
    """A map over batches of a partition sorted by ``keys``: ``work`` gets the rows of one group at a time."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[pa.RecordBatch] = []
        held_key = None
        for batch in batches:
            if not batch.num_rows:
                continue
            columns = [batch.column(k).to_numpy(zero_copy_only=False) for k in keys]
            change = np.flatnonzero(np.any([c[1:] != c[:-1] for c in columns], axis=0)) + 1 if batch.num_rows > 1 else np.zeros(0, int)
            for a, b in zip([0, *change], [*change, batch.num_rows], strict=True):
                key = tuple(c[a] for c in columns)
                if held and key != held_key:
                    if (out := work(pa.Table.from_batches(held))) is not None:
                        yield from out.to_batches()
                    held = []
                held_key = key
                held.append(batch.slice(a, b - a))
        if held and (out := work(pa.Table.from_batches(held))) is not None:
            yield from out.to_batches()

    return lambda batches: trimmed(run(batches))


_PAIR = pa.schema([("a", pa.int64()), ("b", pa.int64())])


def _pairs_of(a: list[int], b: list[int]) -> pa.Table | None:
    return pa.table({"a": pa.array(np.minimum(a, b), pa.int64()), "b": pa.array(np.maximum(a, b), pa.int64())}, schema=_PAIR) if a else None


def first_shared_band(regs: np.ndarray, one: np.ndarray) -> np.ndarray:
    """The first band in which each row of ``regs`` equals ``one`` and is not empty."""
    x, y = regs.reshape(-1, BANDS, BAND), one.reshape(BANDS, BAND)
    return ((x == y).all(2) & (y > 0).any(1)).argmax(1)


def suspects(rows: DataFrame) -> DataFrame:
    """Classes of one block pair, of different components, whose estimate comes near the threshold: one row per class and block pair.

    ``rows``: key, i, j (the block pair), side, hub, cls, root, n_shingles, regs. In a block pair i < j only pairs across
    count. Two classes that share several bands are met in the group of the first one only, and pairs with the hub
    were confirmed before. ``partners`` packs the other classes to confirm, each pair at one of its two.
    """
    low = NUMERATOR / DENOMINATOR - MARGIN
    schema = pa.schema([("key", pa.int64()), ("i", pa.int64()), ("j", pa.int64()), ("cls", pa.int64()), ("partners", pa.binary())])

    def work(group: pa.Table) -> pa.Table | None:
        cls, root, n, side, hub = (group.column(x).to_numpy() for x in ("cls", "root", "n_shingles", "side", "hub"))
        regs = np.frombuffer(b"".join(group.column("regs").to_pylist()), np.uint16).reshape(len(cls), REGISTERS)
        key, i, j = (group.column(x)[0].as_py() for x in ("key", "i", "j"))
        filled = regs[0].reshape(BANDS, BAND).any(1)
        band = int(np.flatnonzero(filled)[np.flatnonzero(band_keys(regs[0], key & 63) == key)[0]])
        _, at, size = np.unique(root, return_inverse=True, return_counts=True)
        rank = np.argsort(np.argsort(-size, kind="stable"))[at]  # the largest component is compared from the other side only
        partners: dict[int, list] = {}
        for k in np.flatnonzero((rank > 0) & (cls != hub)):
            other = np.flatnonzero((rank < rank[k]) & (cls != hub) & (DENOMINATOR * np.minimum(n, n[k]) >= NUMERATOR * np.maximum(n, n[k])) & ((side != side[k]) | (i == j)))
            good = other[estimate(regs[other], regs[k]) >= low]
            good = good[first_shared_band(regs[good], regs[k]) == band]
            if len(good):
                partners.setdefault(int(k), []).extend(cls[good].tolist())
                for g in good.tolist():
                    partners.setdefault(g, [])
        if not partners:
            return None
        at = sorted(partners)
        return pa.table({"key": [key] * len(at), "i": [i] * len(at), "j": [j] * len(at), "cls": cls[at], "partners": [np.array(partners[k], np.int64).tobytes() for k in at]}, schema=schema)

    return rows.sortWithinPartitions("key", "i", "j").mapInArrow(by_group(["key", "i", "j"], work), "key long, i long, j long, cls long, partners binary")


def _linked(p: np.ndarray, q: np.ndarray) -> bool:
    """Whether two sorted sets meet the threshold."""
    if len(p) > len(q):
        p, q = q, p
    at = np.minimum(np.searchsorted(q, p), len(q) - 1)
    common = int((q[at] == p).sum())
    return DENOMINATOR * common >= NUMERATOR * (len(p) + len(q) - common)


def full_sets(docs: DataFrame, classes: DataFrame, reps: DataFrame, files: int | None = None) -> tuple[DataFrame, int]:
    """(cls, shingles) of the given classes, shingled again from one row each, and their number."""
    needed = stored(classes.distinct().join(reps, "cls"), files)
    count = needed.count()

    def sets(batch: pa.RecordBatch) -> dict:
        got = list(shingle_sets(batch.column("text")))
        return {"cls": batch.column("cls"), "own": [class_of(s)[1] if len(s) else None for s in got], "check": batch.column("check"), "shingles": [s.tobytes() for s in got]}

    texts = docs.select(_row().alias("rep"), "text").join(_small(needed, count), "rep")
    found = map_rows(texts.select("cls", "check", "text"), sets, "cls long, own long, check long, shingles binary")
    return found.where("own = check").select("cls", "shingles").dropDuplicates(["cls"]), count


def confirmed_in_groups(docs: DataFrame, suspected: DataFrame, reps: DataFrame, files: int | None = None) -> DataFrame:
    """The pairs among suspects of one block pair whose full sets meet the threshold; a set is sent once to each block pair."""
    full, _ = full_sets(docs, suspected.select("cls"), reps, files)

    def work(group: pa.Table) -> pa.Table | None:
        cls = group.column("cls").to_pylist()
        have = {c: np.frombuffer(x, np.uint64) for c, x in zip(cls, group.column("shingles").to_pylist(), strict=True)}
        a, b = [], []
        for c, partners in zip(cls, group.column("partners").to_pylist(), strict=True):
            for d in np.frombuffer(partners, np.int64).tolist():
                if d in have and _linked(have[c], have[d]):
                    a.append(c)
                    b.append(d)
        return _pairs_of(a, b)

    both = suspected.join(full, "cls").repartition("key", "i", "j").sortWithinPartitions("key", "i", "j")
    return both.mapInArrow(by_group(["key", "i", "j"], work), "a long, b long").distinct()


def confirmed(docs: DataFrame, pairs: DataFrame, reps: DataFrame, files: int | None = None) -> DataFrame:
    """The pairs of classes whose full sets meet the threshold.

    ``reps``: cls, rep (the name of a row whose text has the class), check. Classes are dealt into blocks; a set goes to each block pair that needs it once, however many pairs it has there.
    """
    full, count = full_sets(docs, pairs.select(F.col("a").alias("cls")).union(pairs.select("b")), reps, files)
    blocks = max(1, -(-count // SET_BLOCK))
    block = lambda c: F.pmod(F.xxhash64(c), F.lit(blocks))
    dealt = pairs.select("a", "b", F.least(block("a"), block("b")).alias("i"), F.greatest(block("a"), block("b")).alias("j"))
    wanted = dealt.select("i", "j", F.explode(F.array("a", "b")).alias("cls")).distinct()
    shipped = wanted.join(full, "cls").select("i", "j", "shingles", F.col("cls").alias("a"), F.lit(None).cast("long").alias("b"))
    both = shipped.unionByName(dealt.select("i", "j", F.lit(None).cast("binary").alias("shingles"), "a", "b"))

    def work(group: pa.Table) -> pa.Table | None:
        raw = group.column("shingles").to_pylist()
        a, b = group.column("a").to_pylist(), group.column("b").to_pylist()
        have = {x: np.frombuffer(s, np.uint64) for x, s in zip(a, raw, strict=True) if s is not None}
        out_a, out_b = [], []
        for x, y, s in zip(a, b, raw, strict=True):
            if s is None and x in have and y in have and _linked(have[x], have[y]):
                out_a.append(x)
                out_b.append(y)
        return _pairs_of(out_a, out_b)

    spread = both.repartition("i", "j").sortWithinPartitions("i", "j")
    return spread.mapInArrow(by_group(["i", "j"], work), "a long, b long")


def near_duplicates(docs: DataFrame) -> DataFrame:
    """doc_id, n_shingles, component_id and kept of every row of ``docs``.

    A null or empty text, or one without words, has no shingles and links with nothing: its component is its own id.
    Repeated rows and equal texts are copies. The component of a row with a null id is the least id in it, null if
    there is none; such a row is kept only in the latter case. Rows without an id link others as all rows do. An
    empty table gives no rows. Only doc_id and text are read, so other columns cannot clash.
    """
    files = files_for(docs.count())
    sketched = told_apart(stored(sketches(docs)), files)
    bands = band_rows(sketched)
    hubs = stored(bands.groupBy("key").agg(F.min("cls").alias("hub"), F.max("cls").alias("top")).where("hub < top").drop("top"), files)
    members = stored(bands.join(_small(hubs, hubs.count()), "key").distinct(), files)
    discard(hubs)
    held = members.select("cls").distinct()
    candidates = stored(sketched.join(_small(held, held.count()), "cls", "left_semi").groupBy("cls").agg(
        F.min("row").alias("rep"), F.min("check").alias("check"), F.first(F.struct("n_shingles", "tier", "low", "high")).alias("s")
    ).select("cls", "rep", "check", "s.*"), files)
    reps = candidates.select("cls", "rep", "check")
    sides = candidates.drop("rep", "check")

    def in_tier(rows: DataFrame) -> DataFrame:
        """Adds size and the registers of the tier of the key."""
        own = F.when((F.col("key").bitwiseAND(63)) == F.col("tier"), F.col("low")).otherwise(F.col("high"))
        return rows.join(sides, "cls").withColumn("regs", own).where("regs is not null").drop("tier", "low", "high")

    # each member against the hub of its group
    tier = F.col("key").bitwiseAND(63)
    spokes = members.where("cls != hub").select("hub", "cls", tier.alias("t")).distinct()
    regs = F.when(F.col("t") == F.col("tier"), F.col("low")).otherwise(F.col("high"))
    spokes = spokes.join(sides, "cls").select("hub", "cls", "t", F.col("n_shingles").alias("n"), regs.alias("x"))
    spokes = spokes.join(sides.withColumnRenamed("cls", "hub"), "hub").select("hub", "cls", "n", F.col("n_shingles").alias("m"), "x", regs.alias("y"))
    spokes = spokes.where("x is not null and y is not null").where(F.expr(f"{DENOMINATOR} * least(n, m) >= {NUMERATOR} * greatest(n, m)"))

    def near(batch: pa.RecordBatch) -> dict:
        x, y = (np.frombuffer(b"".join(batch.column(c).to_pylist()), np.uint16).reshape(-1, REGISTERS) for c in ("x", "y"))
        good = estimate(x, y) >= NUMERATOR / DENOMINATOR - MARGIN
        a, b = (batch.column(c).to_numpy()[good] for c in ("hub", "cls"))
        return {"a": np.minimum(a, b), "b": np.maximum(a, b)}

    tested = stored(map_rows(spokes, near, "a long, b long").distinct(), files)
    links = stored(confirmed(docs, tested, reps, files), files)
    roots = stored(components(links, files=files), files)

    # groups that are in more than one component yet: in blocks
    rooted = stored(members.join(roots.withColumnRenamed("node", "cls"), "cls", "left").select("key", "hub", "cls", F.coalesce("root", "cls").alias("root")), files)
    open_ = rooted.groupBy("key").agg(F.min("root").alias("r0"), F.max("root").alias("r1"), F.count("*").alias("size")).where("r0 < r1 and size > 2").select("key", "size")
    blocks = F.ceil(F.col("size") / GROUP_BLOCK)
    own = F.pmod(F.xxhash64("cls"), blocks)
    left = rooted.join(open_, "key").select("key", "hub", "cls", "root", own.alias("o"), F.explode(F.sequence(F.lit(0), blocks - 1)).alias("p"))
    left = left.select("key", "hub", "cls", "root", F.least("o", "p").alias("i"), F.greatest("o", "p").alias("j"), "o")
    left = in_tier(left.withColumn("side", F.col("o").cast("int")).drop("o")).repartition("key", "i", "j")
    suspected = stored(suspects(left), files)
    more = stored(links.union(confirmed_in_groups(docs, suspected, reps, files)), files)
    discard(members, candidates, tested, links, roots, rooted, suspected)
    roots = components(more, files=files)

    # least ids of classes, then of components
    ids = sketched.where("cls is not null").groupBy("cls").agg(F.min("doc_id").alias("own"))
    ids = stored(ids.join(roots.withColumnRenamed("node", "cls"), "cls", "left").select("cls", "own", F.coalesce("root", "cls").alias("root")), files)
    least = ids.groupBy("root").agg(F.min("own").alias("component_id"))
    named = ids.join(least, "root").select("cls", "component_id")
    out = sketched.select("doc_id", "n_shingles", "cls").join(named, "cls", "left")
    part = F.when(F.col("cls").isNull(), F.col("doc_id")).otherwise(F.col("component_id"))
    return out.select("doc_id", "n_shingles", part.alias("component_id"), F.col("doc_id").eqNullSafe(part).alias("kept"))


def keep_one(docs: DataFrame) -> DataFrame:
    """The rows of ``docs`` whose id is the least of its component, one row for each id and text; columns as given.

    Rows with a null id stay only where their component has no id, one for each text. Where every row has an id of
    its own, as one aggregate over the ids tells, texts are not compared again.
    """
    found = near_duplicates(docs.select("doc_id", "text")).where("kept")
    ids = found.select(F.col("doc_id").cast(docs.schema["doc_id"].dataType).alias("doc_id")).where("doc_id is not null").distinct()
    seen = docs.agg(F.count("*").alias("rows"), F.countDistinct("doc_id").alias("ids"), F.count("doc_id").alias("named")).first()
    kept = docs.join(ids, "doc_id", "left_semi")
    if seen["rows"] == seen["ids"]:
        return kept.select(*docs.columns)
    digest = F.sha2(F.col("text"), 256)
    kept = kept.withColumn("_digest", digest).dropDuplicates(["doc_id", "_digest"]).select(*docs.columns)
    if seen["rows"] == seen["named"]:
        return kept
    # texts without an id: numbered past all ids, so that one of each component without an id is found
    nameless = docs.where("doc_id is null").withColumn("_digest", digest)
    numbered = nameless.dropDuplicates(["_digest"]).select("text", F.shiftrightunsigned(F.xxhash64("text"), 1).alias("doc_id"), "_digest")
    lone = docs.where("doc_id is not null").select(F.col("text"), (F.col("doc_id").cast("long") - F.lit(MAX_ID)).alias("doc_id"))
    chosen = near_duplicates(lone.unionByName(numbered.drop("_digest"))).where("kept and doc_id >= 0").select("doc_id").distinct()
    texts = numbered.join(chosen, "doc_id", "left_semi").select(F.col("_digest").alias("_own"))
    named = nameless.join(texts, F.col("_digest").eqNullSafe(F.col("_own")), "left_semi").dropDuplicates(["_digest"])
    return kept.unionByName(named.select(*docs.columns))
