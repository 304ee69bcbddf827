"""N-gram Jaccard join by blocked products of the document by n-gram incidence matrix.

Two documents link when the Jaccard similarity of their sets of n-word
shingles reaches num/den. Exact: no link is lost, whatever the group sizes.

1. Every text becomes a set of 64-bit shingle hashes; documents with equal sets
   form one class, named by a hash of the set, and only one text of it goes on.
2. Under one global order of shingles (rare before frequent) two linking sets
   share at least L of their first |A| - ceil(t|A|) + L shingles, L growing with
   the set. These prefixes are the sparse incidence rows that are shuffled, by shingle.
3. A shingle column with few documents yields its pairs, cut by the size bound;
   a pair needs L common columns. A column with many documents yields a star
   of edges only; the most frequent columns get theirs by partial aggregation, so that none
   meets in one task. The components of both are the groups to look into.
4. Groups are cut into blocks by size band, so that block pairs out of the size
   bound are never formed. A block pair accumulates overlap counts as a matrix
   product over slices of its n-gram columns; it returns a spanning forest of
   its links, never the pairs. A text's set is made again for this from its text.
5. First every block of a group meets the group's first block only, its pivots. In a group of near copies that
   links nearly all documents, and documents known to be connected need not be compared: only those outside the
   group's largest part then meet the others. So a group of near copies of any size ships each set a few times.
6. Components of all links; texts of one doc_id are one document.

The shingle order comes from counts of all occurrences in all documents. It is a hint that only moves work: any order gives the
same links.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import map_arrow, shuffles_dropped, stored
from .components import components

_SPACE = np.zeros(256, dtype=bool)
_SPACE[[0x20, 0x09, 0x0A, 0x0B, 0x0C, 0x0D]] = True
_BASE = 0x9E3779B97F4A7C15
_PIECE = 1 << 20
_POWERS: list[np.ndarray] = []

#: A column of up to this many documents gives pairs, a longer one a star.
DENSE_COLUMN = 64
#: Rows of columns that are looked at together, and pairs made of them at a time.
COLUMN_ROWS, PAIRS = 1 << 16, 1 << 18
#: Common prefix columns asked of a pair: one in so many of the smaller set's shingles, 3 at least.
COMMON_IN, COMMON = 16, 3
#: Documents in a block of the product.
BLOCK = 256
#: n-gram columns in a slice of the product.
SLICE = 4096
#: Shingles that a task packs at a time; bits that name a part of the hash range, whose counts take 4 << (32 - bits) bytes.
COUNTED, PART_BITS = 2_000_000, 8
#: Most entries of the order hint, 5 bytes each, and the least count that makes one; counts from COUNT_LEVELS on are not told apart where the entries are too many.
FREQUENT, LEAST, COUNT_LEVELS = 1 << 22, 16, 4_096
#: Occurrences among those COUNTED from which a shingle is handed on by its whole hash; their sum from which its column's documents are looked at apart.
OFTEN, HOT = 3, 2_048
#: Places of documents in block pairs up to this many are broadcast (some 60 bytes each), beyond it they are shuffled.
BROADCAST_PLACES = 500_000


def _powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    """Powers of the base and of its inverse modulo 2**64, at least ``n``."""
    if not _POWERS or len(_POWERS[0]) < n:
        size = 1 << max(16, int(n).bit_length())
        out = []
        for base in (_BASE, pow(_BASE, -1, 1 << 64)):
            p = np.full(size, base, dtype=np.uint64)
            p[0] = 1
            out.append(np.multiply.accumulate(p))
        _POWERS[:] = out
    return _POWERS[0], _POWERS[1]


def _mix(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


def _hash_words(raw: bytes) -> np.ndarray:
    b = np.frombuffer(raw, dtype=np.uint8)
    inside = ~_SPACE[b]
    edge = np.flatnonzero(np.diff(inside.view(np.int8), prepend=0, append=0))
    start, end = edge[::2], edge[1::2]
    if len(start) == 0:
        return np.empty(0, dtype=np.uint64)
    power, inverse = _powers(len(b) + 1)
    total = np.zeros(len(b) + 1, dtype=np.uint64)
    np.cumsum((b.astype(np.uint64) + np.uint64(1)) * power[: len(b)], out=total[1:])
    return _mix((total[end] - total[start]) * inverse[start])


def word_hashes(text: str | None) -> np.ndarray:
    """A 64-bit hash of each word, A-Z lower-cased; long texts go in pieces that end at white space."""
    raw = (text or "").encode("utf-8", "surrogatepass").lower()
    if len(raw) <= _PIECE:
        return _hash_words(raw)
    out, at = [], 0
    while at < len(raw):
        to = min(len(raw), at + _PIECE)
        while to < len(raw) and not _SPACE[raw[to]]:
            to += 1
        out.append(_hash_words(raw[at:to]))
        at = to
    return np.concatenate(out)


def shingles(text: str | None, n: int) -> np.ndarray:
    """The sorted distinct shingle hashes of a text; with 1 to n-1 words, one for the whole sequence."""
    w = word_hashes(text)
    if len(w) == 0:
        return w
    k = min(n, len(w))
    h = w[: len(w) - k + 1].copy()
    for j in range(1, k):
        h = _mix(h * np.uint64(_BASE) + w[j : len(w) - k + 1 + j])
    return np.unique(h)


def _least_overlap(size: int, num: int, den: int) -> int:
    return -(-num * size // den)


def _common(size, need):
    """Columns that a document's prefix has beyond the shortest one; at most the overlap it needs anyway."""
    return np.minimum(np.maximum(COMMON, -(-size // COMMON_IN)), need)


class Order:
    """Rare shingles come first, by hash; then the frequent ones by their counts' classes (eight to a doubling).

    ``short`` (sorted) are the upper halves of the hashes of frequent shingles; ``h`` (sorted) and ``hot`` tell which whole hashes
    have columns that are looked at apart.
    """

    def __init__(self, short: np.ndarray, count: np.ndarray, h: np.ndarray, often: np.ndarray):
        by_hash, whole = np.argsort(short), np.argsort(h)
        self.short, self.level = short[by_hash], np.minimum(np.log2(np.maximum(count[by_hash], 1)) * 8, 255).astype(np.uint8)
        self.h, self.hot = h[whole], often[whole] >= HOT
        self.apart = self.h[self.hot]

    def _known(self, own: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Which shingles are frequent, and their places."""
        half = (own >> np.uint64(32)).astype(np.uint32)
        at = np.minimum(np.searchsorted(self.short, half), len(self.short) - 1)
        return self.short[at] == half, at

    def prefix(self, own: np.ndarray, num: int, den: int) -> tuple[np.ndarray, np.ndarray]:
        """The columns of a set that are shuffled: ordinary ones, hot ones."""
        need = _least_overlap(len(own), num, den)
        length = len(own) - need + int(_common(len(own), need))
        first = own[:length]
        if len(self.short):
            few = own[: length + length // 2 + 8]  # mostly as many as it takes
            first = few[~self._known(few)[0]][:length]
            if len(first) < length:
                known, at = self._known(own)
                often = own[known][np.argsort(self.level[at[known]], kind="stable")]
                first = np.concatenate([own[~known][:length], often])[:length]
        if len(self.apart) == 0:
            return first, first[:0]
        hot = self.apart[np.minimum(np.searchsorted(self.apart, first), len(self.apart) - 1)] == first
        return first[~hot], first[hot]


def _lists(arrays: list[np.ndarray]) -> pa.Array:
    offsets = np.cumsum([0, *map(len, arrays)]).astype(np.int32)
    flat = np.concatenate(arrays) if arrays else np.empty(0, dtype=np.uint64)
    return pa.ListArray.from_arrays(pa.array(offsets), pa.array(flat.view(np.int64)))


def _packed(values: np.ndarray) -> bytes:
    """Sorted 32-bit numbers, repeats included, as 16-bit steps; a step of all ones only moves on. Or plain, where that is shorter."""
    step = np.diff(values.astype(np.int64), prepend=0)
    far = step // 0xFFFF
    at = np.cumsum(far + 1) - 1
    if len(values) and 2 * (at[-1] + 1) < 4 * len(values):
        out = np.full(int(at[-1]) + 1, 0xFFFF, dtype="<u2")
        out[at] = step - far * 0xFFFF
        return b"s" + out.tobytes()
    return b"p" + values.astype("<u4").tobytes()


def _unpacked(raw: bytes) -> np.ndarray:
    if raw[:1] == b"p":
        return np.frombuffer(raw, dtype="<u4", offset=1).astype(np.int64)
    step = np.frombuffer(raw, dtype="<u2", offset=1)
    return np.cumsum(step, dtype=np.int64)[step != 0xFFFF]


def _part_counts():
    """Rows sorted by part of the hash range to one row a part: halves that occur LEAST times or more, whole hashes counted HOT times or more."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        last, counts, whole = None, np.zeros(1 << (32 - PART_BITS), dtype=np.uint32), []

        def close() -> pa.RecordBatch:
            at = np.flatnonzero(counts >= LEAST)
            half, c = (at + (last << (32 - PART_BITS))).astype("<u4"), counts[at].astype("<u4")
            levels = np.bincount(np.minimum(c, COUNT_LEVELS), minlength=COUNT_LEVELS + 1)
            h, of = np.unique(np.concatenate([x for x, _ in whole]), return_inverse=True)
            often = np.bincount(of, np.concatenate([x for _, x in whole]), minlength=len(h)).astype("<u8")
            columns = [[half.tobytes()], [c.tobytes()], [levels.tolist()], [h[often >= HOT].tobytes()], [often[often >= HOT].tobytes()]]
            return pa.RecordBatch.from_arrays([pa.array(x) for x in columns], names=["half", "c", "levels", "h", "often"])

        for batch in batches:
            for part, raw, h, often in zip(batch.column(0).to_pylist(), *(batch.column(k).to_pylist() for k in (1, 2, 3))):
                if part != last:
                    if last is not None:
                        yield close()
                    last, counts[:] = part, 0
                    whole.clear()
                own, times = np.unique(_unpacked(raw), return_counts=True)
                counts[own] += times.astype(np.uint32)
                whole.append((np.frombuffer(h, dtype="<u8"), np.frombuffer(often, dtype="<u4")))
        if last is not None:
            yield close()

    return run, "half binary, c binary, levels array<long>, h binary, often binary"


def _order_hint(docs: DataFrame, n: int) -> Order:
    """Frequent shingles of all documents, by counts of all occurrences.

    A task hands on the upper halves of every COUNTED shingles' hashes, sorted and packed to two bytes or so each, and whole hashes of those
    that occur OFTEN among them. All of a part of the hash range meet in one array of counts. Where more than FREQUENT reach LEAST, the
    least count rises.
    """

    def pack(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, have = [], 0
        borders = np.arange(1, 1 << PART_BITS, dtype=np.uint64) << np.uint64(64 - PART_BITS)
        mask = np.uint64((1 << (32 - PART_BITS)) - 1)

        def handed() -> pa.RecordBatch:
            all_ = np.sort(np.concatenate(held)) if held else np.empty(0, np.uint64)
            held.clear()
            starts = np.flatnonzero(np.concatenate([[True], all_[1:] != all_[:-1]])) if len(all_) else np.empty(0, np.int64)
            times = np.diff(np.append(starts, len(all_)))
            h, times = all_[starts[times >= OFTEN]], times[times >= OFTEN].astype("<u4")
            edge = np.searchsorted(h, borders)
            halves = np.split((all_ >> np.uint64(32)) & mask, np.searchsorted(all_, borders))
            parts = [(k, _packed(x), y.tobytes(), z.tobytes()) for k, (x, y, z) in enumerate(zip(halves, np.split(h, edge), np.split(times, edge))) if len(x)]
            columns = [pa.array([x[k] for x in parts], pa.int32() if k == 0 else pa.binary()) for k in range(4)]
            return pa.RecordBatch.from_arrays(columns, names=["part", "packed", "h", "often"])

        for batch in batches:
            for text in batch.column(0):
                own = shingles(text.as_py(), n)
                held.append(own)
                have += len(own)
                if have >= COUNTED:
                    yield handed()
                    have = 0
        yield handed()

    packed = map_arrow(docs.select("text"), pack, "part int, packed binary, h binary, often binary")
    run, schema = _part_counts()
    counted = stored(map_arrow(packed.repartition("part").sortWithinPartitions("part"), run, schema), "shingle-counts")
    levels = {r["at"]: r["n"] for r in counted.select(F.posexplode("levels").alias("at", "n")).groupBy("at").agg(F.sum("n").alias("n")).collect()}
    least, room = COUNT_LEVELS + 1, FREQUENT
    while least > LEAST and levels.get(least - 1, 0) <= room:
        least -= 1
        room -= levels.get(least, 0)

    def frequent(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for half, c, h, often in zip(*(batch.column(k).to_pylist() for k in range(4))):
                half, c = np.frombuffer(half, dtype="<u4"), np.frombuffer(c, dtype="<u4")
                columns = [half[c >= least].tobytes(), c[c >= least].tobytes(), h, often]
                yield pa.RecordBatch.from_arrays([pa.array([x]) for x in columns], names=["half", "c", "h", "often"])

    rows = map_arrow(counted.select("half", "c", "h", "often"), frequent, "half binary, c binary, h binary, often binary").collect()
    return Order(*(np.concatenate([np.empty(0, kind), *(np.frombuffer(r[k], dtype=kind) for r in rows)]) for k, kind in (("half", "<u4"), ("c", "<u4"), ("h", "<u8"), ("often", "<u8"))))


def _columns_to_pairs(num: int, den: int):
    """Rows sorted by shingle to candidate pairs and stars; holds COLUMN_ROWS rows or so, and makes PAIRS pairs at a time."""
    schema = pa.schema([("a", pa.int64()), ("b", pa.int64()), ("need", pa.int32()), ("dense", pa.bool_())])

    def out(a, b, need, dense) -> pa.RecordBatch:
        return pa.RecordBatch.from_arrays(
            [pa.array(np.minimum(a, b)), pa.array(np.maximum(a, b)), pa.array(need.astype(np.int32)), pa.array(np.full(a.shape, dense))],
            schema=schema,
        )

    def pairs(ids: np.ndarray, sizes: np.ndarray) -> pa.RecordBatch | None:
        """The pairs of columns of one length, a column a row."""
        i, j = np.triu_indices(ids.shape[1], 1)
        low, high = np.minimum(sizes[:, i], sizes[:, j]), np.maximum(sizes[:, i], sizes[:, j])
        row, pair = np.nonzero((den * low >= num * high) & (ids[:, i] != ids[:, j]))
        if not len(row):
            return None
        low = low[row, pair]
        return out(ids[row, i[pair]], ids[row, j[pair]], _common(low, -(-num * low // den)), False)

    def columns(h, d, s, whole: bool) -> Iterator[pa.RecordBatch]:
        """What complete columns yield; the last one is left out unless ``whole``, but for its star."""
        starts = np.flatnonzero(np.concatenate([[True], h[1:] != h[:-1]]))
        length = np.diff(np.append(starts, len(h)))
        for k in np.flatnonzero(length > DENSE_COLUMN):
            leaves = d[starts[k] + 1 : starts[k] + length[k]]
            yield out(np.full(len(leaves), d[starts[k]]), leaves, np.zeros(len(leaves)), True)
        if not whole:
            starts, length = starts[:-1], length[:-1]
        for n in np.unique(length[(length > 1) & (length <= DENSE_COLUMN)]):
            first, step = starts[length == n], max(1, PAIRS // (n * (n - 1) // 2))
            for at in range(0, len(first), step):
                own = first[at : at + step, None] + np.arange(n)
                if (found := pairs(d[own], s[own])) is not None:
                    yield found

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, have = [], 0
        for batch in batches:
            held.append([batch.column(k).to_numpy(zero_copy_only=False) for k in range(3)])
            have += batch.num_rows
            if have >= COLUMN_ROWS:
                rows = [np.concatenate(x) for x in zip(*held)]
                yield from columns(*rows, False)
                # of a long column, whose star is made, enough rows go on to know its centre and that it is long
                at = np.searchsorted(rows[0], rows[0][-1])
                held = [[x[at : at + DENSE_COLUMN + 1].copy() for x in rows]]
                have = len(held[0][0])
        if have:
            yield from columns(*(np.concatenate(x) for x in zip(*held)), True)

    return run, "a long, b long, need int, dense boolean"


def _block_links(ids: np.ndarray, sets: list[np.ndarray], in_low: np.ndarray, in_high: np.ndarray, num: int, den: int) -> tuple[np.ndarray, np.ndarray]:
    """The product of one pair of blocks: overlap counts by column slices, bounds, and a spanning forest of the links."""
    size = np.array([len(x) for x in sets])
    lower, upper = np.flatnonzero(in_low), np.flatnonzero(in_high)
    if len(ids) < 2 or not len(lower) or not len(upper):
        return ids[:0], ids[:0]
    flat, row = np.concatenate(sets), np.repeat(np.arange(len(sets)), size)
    _, column, times = np.unique(flat, return_inverse=True, return_counts=True)
    shared = times[column] > 1  # an n-gram of one document overlaps with none
    number = np.cumsum(times > 1) - 1
    row, column = row[shared], number[column[shared]]
    order = np.argsort(column, kind="stable")
    row, column = row[order], column[order]
    overlap = np.zeros((len(lower), len(upper)), dtype=np.float32)
    width = int(column[-1]) + 1 if len(column) else 0
    for at in range(0, width, SLICE):
        a, b = np.searchsorted(column, [at, at + SLICE])
        part = np.zeros((len(sets), min(SLICE, width - at)), dtype=np.float32)
        part[row[a:b], column[a:b] - at] = 1
        overlap += part[lower] @ part[upper].T
    common = np.rint(overlap).astype(np.int64)
    total = size[lower][:, None] + size[upper][None, :] - common
    linked = (den * common >= num * total) & (ids[lower][:, None] != ids[upper][None, :])
    label = np.arange(len(ids))
    while True:
        new = label.copy()
        new[lower] = np.minimum(new[lower], np.where(linked, label[upper][None, :], len(ids)).min(axis=1))
        new[upper] = np.minimum(new[upper], np.where(linked, label[lower][:, None], len(ids)).min(axis=0))
        new = new[new]
        if (new == label).all():
            break
        label = new
    moved = np.flatnonzero(label != np.arange(len(ids)))
    return ids[label[moved]], ids[moved]


def _products(num: int, den: int):
    """Rows sorted by block pair to links; holds one pair of blocks at most."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        last, ids, sets, low, high, have = None, [], [], [], [], set()

        def close():
            if len(ids) > 1:
                a, b = _block_links(np.array(ids, dtype=np.int64), sets, np.array(low), np.array(high), num, den)
                if len(a):
                    yield pa.RecordBatch.from_arrays([pa.array(a), pa.array(b)], names=["a", "b"])
            for x in (ids, sets, low, high, have):
                x.clear()

        for batch in batches:
            keys = zip(*(batch.column(k).to_pylist() for k in range(5)))
            own = batch.column(6)
            for k, (key, i, lo, hi) in enumerate(zip(keys, batch.column(5).to_pylist(), batch.column(7).to_pylist(), batch.column(8).to_pylist())):
                if key != last:
                    yield from close()
                    last = key
                if i in have:  # rows that repeat a document
                    continue
                have.add(i)
                ids.append(i)
                sets.append(own[k].values.to_numpy(zero_copy_only=False).copy())
                low.append(lo)
                high.append(hi)
        yield from close()

    return run, "a long, b long"


_PLACE = "struct<component:bigint,a_part:int,a:int,c_part:int,c:int,in_a:boolean,in_c:boolean>"
_KEY = ["component", "a_part", "a", "c_part", "c"]


def _place(a_part: Column, a: Column, c_part: Column, c: Column, in_a: Column, in_c: Column) -> Column:
    """A document's place in the pair of block ``a`` of one part of a group and block ``c`` of another (or the same)."""
    return F.struct(F.col("component").alias("component"), a_part.cast("int").alias("a_part"), a.cast("int").alias("a"), c_part.cast("int").alias("c_part"), c.cast("int").alias("c"), in_a.alias("in_a"), in_c.alias("in_c"))


def _each(count: Column, make) -> Column:
    """make(0), ..., make(count - 1); nothing for a null count."""
    count = F.coalesce(count, F.lit(0))
    return F.when(count > 0, F.transform(F.sequence(F.lit(0), F.greatest(count, F.lit(1)) - 1), make)).otherwise(F.array()).cast(f"array<{_PLACE}>")


def _if(condition: Column, place: Column) -> Column:
    return F.when(condition, F.array(place)).otherwise(F.array()).cast(f"array<{_PLACE}>")


def _beside(member: DataFrame, wide: DataFrame, counts: list[str]) -> DataFrame:
    """``member`` with the block counts of its own size band and, as above_* and below_*, of the bands next to it.

    Sizes further apart can't reach the ratio.
    """
    out = member.join(wide, ["component", "band"])
    for name, shift in (("above", -1), ("below", 1)):
        next_ = wide.select("component", (F.col("band") + shift).alias("band"), *[F.col(c).alias(f"{name}_{c}") for c in counts])
        out = out.join(next_, ["component", "band"], "left")
    return out


def _pivot_places(member: DataFrame) -> DataFrame:
    """Places in the pairs of each block with the first block of its own band and of those beside it. Complete where bands have one block."""
    wide = member.groupBy("component", "band").agg(F.ceil(F.count("*") / F.lit(BLOCK)).cast("int").alias("n"))
    rows = _beside(member, wide, ["n"]).withColumn("block", F.pmod(F.xxhash64("id"), F.col("n")).cast("int"))
    band, block, yes, no, zero = F.col("band"), F.col("block"), F.lit(True), F.lit(False), F.lit(0)
    above, below = F.coalesce("above_n", F.lit(0)) > 0, F.coalesce("below_n", F.lit(0)) > 0
    pivot = F.concat(
        _each(F.col("n"), lambda o: _place(band, zero, band, o, yes, o == 0)),
        _each(F.col("above_n"), lambda o: _place(band, zero, band + 1, o, yes, no)),
        _each(F.col("below_n"), lambda o: _place(band - 1, o, band, zero, no, yes)),
    )
    other = F.concat(
        F.array(_place(band, zero, band, block, no, yes)).cast(f"array<{_PLACE}>"),
        _if(above, _place(band, block, band + 1, zero, yes, no)),
        _if(below, _place(band - 1, zero, band, block, no, yes)),
    )
    return rows.select("id", "n", "component", F.when(block == 0, pivot).otherwise(other).alias("places"))


def _outer_places(member: DataFrame) -> DataFrame:
    """Places of the pairs that the pivots left open: documents outside their group's largest part (``inside`` tells) with all others in reach.

    Parts are size bands, twice the band for those outside and one more for those inside.
    """
    share = lambda inside: F.ceil(F.sum(F.when(F.col("inside") == inside, 1).otherwise(0)) / F.lit(BLOCK)).cast("int")
    wide = member.groupBy("component", "band").agg(share(False).alias("u"), share(True).alias("l"))
    rows = _beside(member, wide, ["u", "l"])
    rows = rows.withColumn("block", F.pmod(F.xxhash64("id"), F.greatest(F.when(F.col("inside"), F.col("l")).otherwise(F.col("u")), F.lit(1))).cast("int"))
    block, yes, no = F.col("block"), F.lit(True), F.lit(False)
    out, in_ = F.col("band") * 2, F.col("band") * 2 + 1
    outside = F.concat(
        _each(F.col("u"), lambda o: _place(out, F.least(block, o), out, F.greatest(block, o), block <= o, block >= o)),
        _each(F.col("above_u"), lambda o: _place(out, block, out + 2, o, yes, no)),
        _each(F.col("below_u"), lambda o: _place(out - 2, o, out, block, no, yes)),
        _each(F.col("l"), lambda o: _place(out, block, in_, o, yes, no)),
        _each(F.col("above_l"), lambda o: _place(out, block, in_ + 2, o, yes, no)),
        _each(F.col("below_l"), lambda o: _place(out, block, in_ - 2, o, yes, no)),
    )
    inside = F.concat(
        _each(F.col("u"), lambda o: _place(out, o, in_, block, no, yes)),
        _each(F.col("below_u"), lambda o: _place(out - 2, o, in_, block, no, yes)),
        _each(F.col("above_u"), lambda o: _place(out + 2, o, in_, block, no, yes)),
    )
    return rows.select("id", F.when(F.col("inside"), inside).otherwise(outside).alias("places")).where(F.size("places") > 0)


def _products_of(docs: DataFrame, placed: DataFrame, classes: DataFrame, n: int, num: int, den: int) -> DataFrame:
    """Links (a, b: class keys) that the block pairs of ``placed`` (id, places) hold."""

    def sets(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for at in range(0, batch.num_rows, 256):
                part = batch.slice(at, 256)
                found = [shingles(t, n) for t in part.column(1).to_pylist()]
                own = [_mark(x) for x in found]
                keep = np.flatnonzero(np.array([k == i for k, i in zip(own, part.column(0).to_pylist())], dtype=bool))  # an id may have other texts
                part = part.take(pa.array(keep))
                yield pa.RecordBatch.from_arrays([part.column(0), _lists([found[k] for k in keep]), part.column(2)], names=["id", "own", "places"])

    placed = stored(placed.join(classes.select(F.col("key").alias("id"), "first"), "id"), "shingle-places")
    if (placed.agg(F.sum(F.size("places"))).first()[0] or 0) <= BROADCAST_PLACES:
        placed = F.broadcast(placed)
    named = docs.join(placed, F.col("doc_id") == F.col("first")).select("id", "text", "places")
    schema = named.select("id", F.array().cast("array<bigint>").alias("own"), "places").schema
    rows = map_arrow(named, sets, schema).select("id", "own", F.explode("places").alias("at"))
    rows = rows.select(*[F.col(f"at.{k}").alias(k) for k in _KEY], "id", "own", F.col("at.in_a").alias("in_low"), F.col("at.in_c").alias("in_high"))
    run, schema = _products(num, den)
    return map_arrow(rows.repartition(*_KEY).sortWithinPartitions(*_KEY), run, schema)


def _group_links(docs: DataFrame, groups: DataFrame, classes: DataFrame, n: int, num: int, den: int) -> DataFrame:
    """Links within the candidate groups (id, component)."""
    ratio = float(np.log(den / num)) * (1 + 1e-9) if num < den else 1.0  # a little wider, against rounding
    band = F.floor(F.log(F.col("n_shingles").cast("double")) / F.lit(ratio)).cast("int")
    member = stored(groups.join(classes.select(F.col("key").alias("id"), "n_shingles"), "id").select("id", "component", band.alias("band")), "shingle-groups")
    pivots = stored(_pivot_places(member), "pivot-places")
    links = stored(_products_of(docs, pivots.select("id", "places"), classes, n, num, den), "pivot-links")
    large = pivots.where("n > 1").select("component").distinct()
    open_ = member.join(large, "component", "left_semi")
    if open_.isEmpty():
        return links
    parts = components(links).select("id", F.col("component").alias("part"))
    known = stored(open_.join(parts, "id", "left").select("id", "component", "band", F.coalesce("part", "id").alias("part")), "group-parts")
    sizes = known.groupBy("component", "part").agg(F.count("*").alias("n"))
    largest = sizes.groupBy("component").agg(F.max(F.struct("n", "part"))["part"].alias("largest"))
    known = stored(known.join(largest, "component").select("id", "component", "band", (F.col("part") == F.col("largest")).alias("inside")), "group-insides")
    if known.where(~F.col("inside")).isEmpty():
        return links
    rest = known.join(known.where(~F.col("inside")).select("component").distinct(), "component", "left_semi")
    return links.unionByName(_products_of(docs, _outer_places(rest), classes, n, num, den))


def _mark(own: np.ndarray) -> int | None:
    """The name of a set's class, 64 bits; an empty set has none."""
    return int.from_bytes(hashlib.blake2b(own.tobytes(), digest_size=8).digest(), "little", signed=True) if len(own) else None


def ngram_jaccard_join(docs: DataFrame, n: int = 5, num: int = 80, den: int = 100) -> DataFrame:
    """Classes of documents whose n-word shingle sets have a Jaccard similarity of num/den or more.

    ``docs`` needs doc_id and text; other columns are ignored, whatever their
    names. Returns a row per input row: doc_id, n_shingles (size of the set) and
    component_id (the smallest doc_id reachable by links, itself included).
    A null or empty text has an empty set, which links with nothing. Equal texts
    link. Rows that repeat a doc_id are one document with several texts, each of which may link it; a null
    doc_id gets a row with a null component_id. An empty table gives no rows.
    """
    if not 0 < num <= den:
        raise ValueError("the similarity must be above 0 and at most 1")
    spark = docs.sparkSession
    docs = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    order = spark.sparkContext.broadcast(_order_hint(docs, n))
    shuffles_dropped(spark)  # the counts', about half the input

    def profile(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for at in range(0, batch.num_rows, 256):
                part = batch.slice(at, 256)
                sizes, marks, prefixes = [], [], []
                for text in part.column(1).to_pylist():
                    own = shingles(text, n)
                    sizes.append(len(own))
                    marks.append(_mark(own))
                    prefixes.append(order.value.prefix(own, num, den) if len(own) else (own, own))
                columns = [part.column(0), pa.array(sizes, pa.int64()), pa.array(marks, pa.int64()), _lists([p for p, _ in prefixes]), _lists([h for _, h in prefixes])]
                yield pa.RecordBatch.from_arrays(columns, names=["doc_id", "n_shingles", "key", "prefix", "hot"])

    seen = stored(map_arrow(docs, profile, "doc_id long, n_shingles long, key long, prefix array<long>, hot array<long>"), "shingle-prefixes")
    named = seen.where("key is not null and doc_id is not null")
    # stored, so that the joins below read it apart from its aggregation: Spark can then split a class that holds many documents
    classes = stored(named.groupBy("key").agg(F.min("doc_id").alias("first"), F.max("n_shingles").alias("n_shingles")), "shingle-classes")
    heads = named.join(classes.select(F.col("first").alias("doc_id"), "key").hint("shuffle_hash"), ["doc_id", "key"], "left_semi")

    hot = stored(heads.select(F.explode("hot").alias("h"), "key", "n_shingles").distinct(), "hot-columns")
    # at most FREQUENT rows of 24 bytes: only shingles of the order hint are hot
    stars = F.broadcast(stored(hot.groupBy("h").agg(F.count("*").alias("n"), F.min("key").alias("centre")).where(F.col("n") > DENSE_COLUMN).select("h", "centre"), "star-columns"))
    star_edges = hot.join(stars, "h").where("key <> centre").select(F.col("centre").alias("a"), F.col("key").alias("b"))
    rows = heads.select(F.explode("prefix").alias("h"), "key", "n_shingles").unionByName(hot.join(stars, "h", "left_anti").select("h", "key", "n_shingles"))
    run, schema = _columns_to_pairs(num, den)
    found = stored(map_arrow(rows.repartition("h").sortWithinPartitions("h"), run, schema), "shingle-candidates")

    pairs = found.where("not dense").groupBy("a", "b").agg(F.count("*").alias("common"), F.min("need").alias("need")).where("common >= need").select("a", "b")
    groups = components(pairs.union(found.where("dense").select("a", "b")).union(star_edges))
    shuffles_dropped(spark)  # the columns', before sets are shipped
    links = _group_links(docs, groups, classes, n, num, den)
    # texts of one doc_id are linked through it
    several = named.groupBy("doc_id").agg(F.min("key").alias("a"), F.max("key").alias("b")).where("a <> b")
    same = named.select("doc_id", F.col("key").alias("b")).join(several.select("doc_id", "a"), "doc_id").select("a", "b").where("a <> b")
    reach = components(links.unionByName(same)).withColumnRenamed("id", "key")
    joined = stored(reach.join(classes.select("key", "first"), "key"), "linked-classes")
    least = joined.groupBy("component").agg(F.min("first").alias("component_id"))
    linked = joined.join(least, "component").select("key", "component_id")
    every = stored(classes.join(linked, "key", "left").select("key", F.coalesce("component_id", "first").alias("component_id")), "class-components")
    out = seen.select("doc_id", "n_shingles", "key").join(every, "key", "left")
    return out.select("doc_id", "n_shingles", F.when(F.col("doc_id").isNotNull(), F.coalesce("component_id", "doc_id")).alias("component_id"))
