"""Exact Jaccard self-join of shingle sets by universe partitions and the pigeonhole principle.

A text's set holds the hashes of its distinct runs of five words. Two sets link when 100 times their intersection
is at least ``percent`` times their union, which bounds their symmetric difference by H = (|a| + |b|) / 7 at 75.

*Partition.* Sets are told apart by size bands; for each band the universe of hashes is cut into m segments, equal
ranges of hashes. A set that may link with sets of the next band also takes part there. A segment's content is the
subset of the set's hashes in it.

*Allocation.* Every difference of two linked sets spoils one segment at most, so a set with more than H non-empty
segments shares a content with any set it links with, and its H + 1 cheapest contents are enough: those before the
first shared one are spoilt. Contents are ordered by cost, then by hash. The cost of a content is the frequency of its
rarest hash, counted over all texts: costly segments get nothing, cheap ones their content. A thin set, of fewer
segments, gets one-deletion neighbourhoods on all of them: it emits every content and every content less one hash. If
two thin sets share none of these, each segment that both fill differs twice and each other one once, which makes at
least as many differences as both have segments, more than H. How many segments a band has is chosen by expected cost:
few segments make contents selective and sets thin, many the opposite. In bands of small sets, where hashes might pile
up in a few segments, every hash is a segment of its own.

*Candidates.* Contents meet by key, each class of equal sets once for each task. First every bucket is a star around its
smallest member: sizes and parity bitmaps, which bound the difference from below, rule out most pairs, the rest is
verified on the whole sets. What is linked then need not be compared again: in buckets where several components meet,
members of different components are compared by size and bitmap, in blocks that tasks take apart. Those that may link form
groups, in which whole sets are compared until all is linked that can be. Keys that the counts show to be hot are dealt over several groups and put together by their heads.

Equal sets are one class throughout, known by 128 bits of a digest of the set; buckets hold 48 of them, and members
that share those are all compared. Components are found by alternating large and small stars.

Defined results: a null text, or one without words, has an empty set and links with nothing; texts of fewer than five
words are one shingle, equal only to the same words; repeated rows are rows of the result, with equal component, and
rows that share an id with different texts are rows of their own; a row without an id takes part like any other, and
a component of such rows alone has no name; ties do not arise, as all links count; an empty table gives an empty
result; ``join`` returns its own columns, ``keep_one`` all columns of the input, one row for each component.
"""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ndv.llm.common import cut, few, lean, texts

SHINGLE = 5
PERCENT = 75
#: Size bands widen by this factor.
BAND_RATIO = 2.37
#: Segments for each unavoidable difference that are weighed against each other, and the cost of a content of frequent
#: hashes only, in rows.
SEGMENT_SHARES, MEETING_COST = (0.95, 1.05, 1.15, 1.3, 1.5, 2.0, 3.0), 50
#: A hash counted so often is frequent; so many of them are known to all tasks. They steer costs, never results.
FREQUENT, KNOWN, COUNTED = 16, 1 << 16, 1 << 20
#: Occurrences, as a power of two, from which a content is dealt over several groups.
SALT_LEVEL = 16
#: Rows that a group of keys should have, members of a block, and pairs with one head that a task verifies.
GROUP_ROWS, BLOCK, STAR = 1_000_000, 4096, 4096
#: Members of a block whose texts a task holds.
SETTLED = 512
#: Rows of ids and digests that are broadcast to fetch texts.
FEW_TEXTS = 200_000
CHUNK_BYTES, FLUSH_ROWS = 120_000, 400_000

U = np.uint64
ODD = [U(x) for x in (0x9E3779B97F4A7C15, 0xC2B2AE3D27D4EB4F, 0x165667B19E3779F9, 0xD6E8FEB86659FD93, 0xA0761D6478BD642F, 0xE7037ED1A0B428DB)]
BASE = 0x2545F4914F6CDD1D
INVERSE = pow(BASE, -1, 1 << 64)
LOWER = np.arange(256, dtype=np.uint8)
LOWER[65:91] += 32
BYTE = np.random.default_rng(5).integers(1, 1 << 63, 256, dtype=np.uint64) * U(2) + U(1)
BYTE = BYTE[LOWER]
SPACE = np.zeros(256, bool)
SPACE[[9, 10, 11, 12, 13, 32]] = True
_powers: list[np.ndarray] = []


def mix(x: np.ndarray) -> np.ndarray:
    """A bijection of 64-bit numbers that spreads them."""
    x = (x ^ (x >> U(30))) * U(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> U(27))) * U(0x94D049BB133111EB)
    return x ^ (x >> U(31))


def powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    if not _powers or len(_powers[0]) < n:
        size = max(n, CHUNK_BYTES + 1)
        both = [np.full(size, U(b)) for b in (BASE, INVERSE)]
        for x in both:
            x[0] = U(1)
        _powers[:] = [np.multiply.accumulate(x) for x in both]
    return _powers[0][:n], _powers[1][:n]


def sets_of(chunk: list[bytes]) -> list[np.ndarray]:
    """Sorted distinct shingle hashes of each text; all texts of the chunk are hashed together."""
    with np.errstate(over="ignore"):
        return _sets_of(chunk)


def _sets_of(chunk: list[bytes]) -> list[np.ndarray]:
    data = np.frombuffer(b" ".join(chunk) + b" ", np.uint8)
    ends = np.cumsum([len(t) + 1 for t in chunk])
    space = SPACE[data]
    edge = np.flatnonzero(space[1:] != space[:-1]) + 1
    if not space[0]:
        edge = np.concatenate([[0], edge])
    starts, stops = edge[0::2], edge[1::2]
    up, down = powers(len(data) + 1)
    total = np.zeros(len(data) + 1, U)
    np.cumsum(BYTE[data] * up[:-1], out=total[1:])
    words = mix((total[stops] - total[starts]) * down[starts])
    first = np.searchsorted(starts, np.concatenate([[0], ends[:-1]]))
    last = np.append(first[1:], len(starts))
    n = len(words)
    if n >= SHINGLE:
        shingles = mix(sum(words[j : n - SHINGLE + 1 + j] * ODD[j] for j in range(SHINGLE)))
    out = []
    for a, b in zip(first.tolist(), last.tolist(), strict=True):
        if b - a >= SHINGLE:
            out.append(np.unique(shingles[a : b - SHINGLE + 1]))
        elif b > a:
            own = words[a:b]
            out.append(mix(np.array([sum((own[j] * ODD[j] for j in range(b - a)), ODD[5] * U(b - a))], U)))
        else:
            out.append(np.zeros(0, U))
    return out


def sets_in(column: pa.Array) -> Iterator[tuple[int, np.ndarray]]:
    """(row, set) of a column of texts, chunk by chunk."""
    chunk, begin, size = [], 0, 0
    for i in range(len(column)):
        text = column[i].as_buffer()
        chunk.append(text.to_pybytes() if text is not None else b"")
        size += len(chunk[-1]) + 1
        if size >= CHUNK_BYTES or i + 1 == len(column):
            yield from zip(range(begin, i + 1), sets_of(chunk), strict=True)
            chunk, begin, size = [], i + 1, 0


def digest(s: np.ndarray) -> bytes:
    """128 bits that tell sets apart."""
    with np.errstate(over="ignore"):
        sums = [mix(s ^ ODD[2]).sum(dtype=U) + U(len(s)) * ODD[1], mix(s ^ ODD[3]).sum(dtype=U) + U(len(s)) * ODD[0]]
        return mix(np.array(sums, U)).tobytes()


def handle(cls: bytes) -> int:
    """The 48 bits of a digest that buckets hold."""
    return int.from_bytes(cls[:6], "little")


def bitmap(s: np.ndarray) -> bytes:
    """Parities of a set's counts in 2n to 4n cells: the cells in which two bitmaps differ bound the sets' difference."""
    cells = max(64, 1 << (2 * len(s) - 1).bit_length())
    odd = np.bincount((s & U(cells - 1)).astype(np.intp), minlength=cells) & 1
    return np.packbits(odd.astype(np.uint8), bitorder="little").tobytes()


def halved(bits: np.ndarray) -> np.ndarray:
    """The bitmap, or bitmaps by row, of half as many cells."""
    half = bits.shape[-1] // 2
    return bits[..., :half] ^ bits[..., half:]


class Bands:
    """Sizes' bands, and for each its segments and what its sets need."""

    def __init__(self, percent: int = PERCENT, common: float = 0.0, largest: int = 1 << 40):
        self.percent, self.common = percent, common
        self.low = [1]
        while self.low[-1] <= largest:
            self.low.append(max(self.partner(self.low[-1]) + 1, self.low[-1] + 1, int(self.low[-1] * BAND_RATIO)))
        self.chosen: dict[int, int | None] = {}

    def partner(self, n: int) -> int:
        """Largest size that may link with n."""
        return n * 100 // self.percent

    def bound(self, a: int, b: int) -> int:
        """Largest symmetric difference of linked sets of these sizes."""
        return (a + b) * (100 - self.percent) // (100 + self.percent)

    def spaces(self, n: int) -> list[int]:
        """The bands a set takes part in: its own, and the next if a partner may be there."""
        j = int(np.searchsorted(self.low, n, side="right")) - 1
        return [j, j + 1] if self.partner(n) >= self.low[j + 1] else [j]

    def need(self, n: int, space: int) -> int:
        return self.bound(n, min(self.partner(n), self.low[space + 1] - 1)) + 1

    def segments(self, space: int) -> int | None:
        """Segments of a band, by expected cost; None if every hash is one of its own."""
        if space not in self.chosen:
            self.chosen[space] = self.cheapest(space)
        return self.chosen[space]

    def cheapest(self, space: int) -> int | None:
        sizes = np.unique(np.geomspace(max(1, self.low[space] * self.percent / 100), self.low[space + 1] - 1, 9).astype(int)).tolist()
        top = self.bound(sizes[-1], sizes[-1]) + 1
        best, least = None, sum(self.need(n, space) * (1 + MEETING_COST * self.common) for n in sizes)
        for share in SEGMENT_SHARES:
            m = max(2, math.ceil(share * top))
            cost = sum(self.cost(n, m, self.need(n, space)) for n in sizes)
            if cost < least:
                best, least = m, cost
        return best

    def cost(self, n: int, m: int, need: int) -> float:
        """Expected rows that a set of n emits over m segments, and the price of those that meet too much."""
        piled = n * (100 - self.percent) // (100 + self.percent)
        if piled >= m or piled and math.log2(math.comb(m, piled)) + n * math.log2(piled / m) > -60 or not piled and n > 1:
            return math.inf  # hashes might gather in so few segments that deletions are not enough
        empty = math.exp(-n / m)
        filled = m * (1 - empty)
        spread = math.sqrt(max(m * empty * (1 - (1 + n / m) * empty), 1e-9))
        thin = 0.5 * math.erfc((filled + 0.5 - need) / spread / math.sqrt(2))
        rows = (1 - thin) * need + thin * (filled + n)
        return rows * (1 + MEETING_COST * self.common ** (n / filled))


def signatures(s: np.ndarray, bands: Bands, frequent: tuple[np.ndarray, np.ndarray]) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """Keys that a set emits and their costs, band by band."""
    n = len(s)
    hashes, powers_ = frequent
    level = np.zeros(n, np.int64)
    if len(hashes):
        at = np.minimum(np.searchsorted(hashes, s), len(hashes) - 1)
        level = np.where(hashes[at] == s, powers_[at], 0)
    spread = mix(s ^ ODD[4])
    for space in bands.spaces(n):
        m, band = bands.segments(space), U(space + 1) * ODD[1]
        if m is None:
            segment, begin = np.zeros(n, U), np.arange(n)
        else:
            segment = ((s >> U(32)) * U(m)) >> U(32) if m < 1 << 31 else s // U((1 << 64) // m + 1)
            begin = np.concatenate([[0], np.flatnonzero(segment[1:] != segment[:-1]) + 1])
        place = segment * ODD[0] + band
        sums = np.add.reduceat(spread, begin)
        keys, cost = mix(sums + place[begin]), np.minimum.reduceat(level, begin)
        need = bands.need(n, space)
        if len(keys) >= need:
            if len(keys) > need:
                order = (mix(keys ^ ODD[2]) >> U(6)) | (cost.astype(U) << U(58))
                cheap = np.argpartition(order, need - 1)[:need]
                keys, cost = keys[cheap], cost[cheap]
            yield keys, cost
            continue
        # a thin set: its contents and its one-deletion neighbourhoods
        yield keys, cost
        size = np.diff(np.append(begin, n))
        several = np.repeat(size, size) > 1
        if several.any():
            own = np.repeat(cost, size)
            lowest = level == own
            second = np.minimum.reduceat(np.where(lowest, 63, level), begin)
            sole = lowest & (np.repeat(np.add.reduceat(lowest.astype(np.int64), begin), size) == 1)
            without = mix(np.repeat(sums, size) - spread + place)
            yield without[several], np.where(sole, np.repeat(second, size), own)[several]


DESCRIBED = "th long, n long, cls binary, node long, bits binary, h long, times long"


def _describe(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """A row for each text, and at last rows of hashes that many of the task's sets hold, each class counted once."""
    seen: set[bytes] = set()
    held, size, often = [], 0, [np.zeros((0, 2), np.int64)]
    kind = pa.int64()
    names = ["id", *(x.split()[0] for x in DESCRIBED.split(", "))]

    def count() -> None:
        nonlocal held, size
        h = np.concatenate(held)
        held, size = [], 0
        h.sort()
        again, times = np.unique(h[1:][h[1:] == h[:-1]], return_counts=True)
        often.append(np.stack([again.view(np.int64), times + 1], 1))

    for batch in batches:
        kind = batch.schema.field(0).type
        n, classes, nodes, bits = [], [], [], []
        for _, s in sets_in(batch.column(2)):
            n.append(len(s))
            cls = digest(s) if len(s) else None
            classes.append(cls)
            nodes.append(handle(cls) if cls else None)
            fresh = cls is not None and cls not in seen
            bits.append(bitmap(s) if fresh else None)
            if fresh:
                if len(seen) >= 1_000_000:
                    seen.clear()
                seen.add(cls)
                held.append(s)
                size += len(s)
                if size >= COUNTED:
                    count()
        rest = [pa.nulls(len(n), pa.int64())] * 2
        cols = [batch.column(0), batch.column(1), pa.array(n, pa.int64()), pa.array(classes, pa.binary()), pa.array(nodes, pa.int64()), pa.array(bits, pa.binary()), *rest]
        yield pa.RecordBatch.from_arrays(cols, names=names)
    if held:
        count()
    told = np.concatenate(often)
    if len(told):
        h, at = np.unique(told[:, 0], return_inverse=True)
        times = np.bincount(at, weights=told[:, 1]).astype(np.int64)
        most = np.argsort(-times, kind="stable")[:KNOWN]
        for i in range(0, len(most), 5000):
            part = most[i : i + 5000]
            none = [pa.nulls(len(part), k) for k in (kind, pa.int64(), pa.int64(), pa.binary(), pa.int64(), pa.binary())]
            yield pa.RecordBatch.from_arrays([*none, pa.array(h[part]), pa.array(times[part])], names=names)


def _emit(bands: Bands, groups: int, frequent):
    def packed(held: list, spots: list) -> pa.RecordBatch:
        key, node, spot = (np.concatenate(x) for x in (*zip(*held, strict=True), spots))
        order = np.lexsort((key, spot))
        key, node, spot = key[order], node[order], spot[order]
        begin = np.concatenate([[0], np.flatnonzero(spot[1:] != spot[:-1]) + 1])
        # bytes of equal worth side by side: those of sorted keys compress
        key, node = key.astype(">u4").view(np.uint8).reshape(-1, 4), node.astype("<i8").view(np.uint8).reshape(-1, 8)[:, :6]
        blobs = [key[a:b].T.tobytes() + node[a:b].tobytes() for a, b in zip(begin.tolist(), [*begin[1:].tolist(), len(key)], strict=True)]
        return pa.RecordBatch.from_arrays([pa.array(spot[begin], pa.int32()), pa.array(blobs, pa.binary())], names=["spot", "rows"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, spots, size = [], [], 0
        seen: set[bytes] = set()
        common = frequent.value
        with np.errstate(over="ignore"):
            for batch in batches:
                for _, s in sets_in(batch.column(0)):
                    if not len(s):
                        continue
                    cls = digest(s)
                    if cls in seen:
                        continue
                    if len(seen) >= 1_000_000:
                        seen.clear()
                    seen.add(cls)
                    node = handle(cls)
                    for keys, cost in signatures(s, bands, common):
                        spot = keys >> U(32)
                        hot = cost > SALT_LEVEL
                        if hot.any():
                            salt = np.where(hot, node & ((1 << np.maximum(cost - SALT_LEVEL, 0)) - 1), 0).astype(U)
                            spot = (spot + salt * ODD[0]) % U(groups) + hot.astype(U) * U(groups)
                        else:
                            spot = spot % U(groups)
                        held.append(((keys & U(0xFFFFFFFF)).astype(np.uint32), np.full(len(keys), node)))
                        spots.append(spot.astype(np.int32))
                        size += len(keys)
                    if size >= FLUSH_ROWS:
                        yield packed(held, spots)
                        held, spots, size = [], [], 0
        if size:
            yield packed(held, spots)

    return run


#: A block of a bucket's members, in order; ``whole`` if it is all of the bucket.
FOUND = "bucket long, whole boolean, members array<long>"


def _meet(groups: int):
    """What shares a key within a group of keys; buckets of equal members are one."""

    def run(table: pa.Table) -> pa.Table:
        keys, nodes = [], []
        for x in table.column("rows"):
            raw = np.frombuffer(x.as_buffer(), np.uint8)
            n = len(raw) // 10
            keys.append(np.ascontiguousarray(raw[: 4 * n].reshape(4, n).T).view(">u4").ravel().astype(np.uint32))
            wide = np.zeros((n, 8), np.uint8)
            wide[:, :6] = raw[4 * n :].reshape(n, 6)
            nodes.append(wide.view("<i8").ravel())
        salted = table.column("spot")[0].as_py() >= groups
        key, node = np.concatenate(keys), np.concatenate(nodes)
        order = np.argsort(key, kind="stable")
        if not salted and len(key):
            key_ = key[order]
            same = np.append(key_[1:] == key_[:-1], False)
            order = order[same | np.append(False, same[:-1])]
            del key_, same
        key, node = key[order], node[order]
        order = np.lexsort((node, key))
        key, node = key[order], node[order]
        if len(key):
            fresh = np.append(True, (key[1:] != key[:-1]) | (node[1:] != node[:-1]))
            key, node = key[fresh], node[fresh]
        begin = np.concatenate([[0], np.flatnonzero(key[1:] != key[:-1]) + 1]).astype(np.intp) if len(key) else np.zeros(0, np.intp)
        size = np.diff(np.append(begin, len(key)))
        with np.errstate(over="ignore"):
            if salted:
                name = mix(key[begin].astype(U) ^ ODD[5])
            else:
                begin, size, all_ = begin[size > 1], size[size > 1], begin
                name = mix(np.add.reduceat(mix(node.view(U)), all_)[np.isin(all_, begin)] + size.astype(U)) if len(begin) else np.zeros(0, U)
                name, at = np.unique(name, return_index=True)
                begin, size = begin[at], size[at]
        parts = -(-size // BLOCK)
        which = np.repeat(np.arange(len(size)), parts)
        number = np.arange(len(which)) - np.repeat(np.cumsum(parts) - parts, parts)
        start, length = begin[which] + number * BLOCK, np.minimum(BLOCK, size[which] - number * BLOCK)
        ends = np.cumsum(length)
        at = np.repeat(start - (ends - length), length) + np.arange(ends[-1] if len(ends) else 0)
        members = pa.ListArray.from_arrays(pa.array(np.append(0, ends), pa.int32()), pa.array(node[at]))
        whole = pa.array((parts[which] == 1) & (not salted))
        return pa.table({"bucket": pa.array(name[which].view(np.int64)), "whole": whole, "members": members})

    return run


def _able(percent: int):
    """Keeps the pairs that sizes and bitmaps allow to link."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            keep = []
            for n, o, x, y in zip(*(batch.column(c).to_pylist() for c in ("n_a", "n_b", "bits_a", "bits_b")), strict=True):
                x, y = np.frombuffer(x, np.uint64), np.frombuffer(y, np.uint64)
                while len(x) > len(y):
                    x = halved(x)
                while len(y) > len(x):
                    y = halved(y)
                keep.append((100 + percent) * int(np.bitwise_count(x ^ y).sum()) <= (100 - percent) * (n + o))
            mask = pa.array(keep, pa.bool_())
            yield pa.RecordBatch.from_arrays([batch.column("a").filter(mask), batch.column("b").filter(mask)], names=["a", "b"])

    return run


def linked(a: np.ndarray, b: np.ndarray, percent: int) -> bool:
    """Whether two whole sets link."""
    small, large = (a, b) if len(a) < len(b) else (b, a)
    at = np.minimum(np.searchsorted(large, small), len(large) - 1)
    both = int((large[at] == small).sum())
    return 100 * both >= percent * (len(a) + len(b) - both)


def _verify(percent: int):
    """Of rows ``head, cls, text`` that follow their head's own, the pairs whose whole sets link."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        head, top = None, np.zeros(0, U)
        for batch in batches:
            heads, classes = batch.column("head").to_pylist(), batch.column("cls").to_pylist()
            a, b = [], []
            for i, s in sets_in(batch.column("text")):
                cls = classes[i]
                if not len(s) or digest(s) != cls:  # another text under a repeated id
                    continue
                if cls == heads[i]:
                    head, top = cls, s
                elif head == heads[i] and linked(s, top, percent):
                    a.append(head)
                    b.append(cls)
            yield pa.RecordBatch.from_arrays([pa.array(a, pa.binary()), pa.array(b, pa.binary())], names=["a", "b"])

    return run


def passing(n: np.ndarray, side: np.ndarray, label: np.ndarray, bits: list[np.ndarray], percent: int) -> Iterator[tuple[int, np.ndarray]]:
    """(i, partners): pairs of ascending sizes ``n`` that sizes and bitmaps allow to link, of different labels.

    Side 0 is paired with itself, side 1 with side 2. ``label`` may change between steps.
    """
    folds = math.ceil(math.log2(100 / percent))
    width = np.array([len(x) for x in bits])
    own = {w: (np.flatnonzero(width == w), np.stack([x for x in bits if len(x) == w])) for w in np.unique(width).tolist()}
    for w, (at, maps) in own.items():
        wider = [(at, maps, False)]
        for fold in range(1, folds + 1):  # a larger partner's bitmap may be as many times as wide
            if w << fold in own:
                others, theirs = own[w << fold]
                for _ in range(fold):
                    theirs = halved(theirs)
                wider.append((others, theirs, True))
        for i, x in zip(at.tolist(), maps, strict=True):
            for others, theirs, larger in wider:
                begin = 0 if larger else int(np.searchsorted(others, i, side="right"))
                end = int(np.searchsorted(n[others], n[i] * 100 // percent, side="right"))
                if begin >= end:
                    continue
                o = others[begin:end]
                able = (label[o] != label[i]) & ((side[o] != side[i]) | (side[o] == 0))
                if not able.any():
                    continue
                apart = np.bitwise_count(theirs[begin:end][able] ^ x).sum(1).astype(np.int64)
                o = o[able]
                o = o[(100 + percent) * apart <= (100 - percent) * (n[o] + n[i])]
                if len(o):
                    yield i, o


def by_unit(batches: Iterator[pa.RecordBatch], columns: tuple[str, ...]) -> Iterator[list[tuple]]:
    """The rows of each unit, which come together."""
    unit, rows = None, []
    for batch in batches:
        for row in zip(*(batch.column(c).to_pylist() for c in ("unit", *columns)), strict=True):
            if row[0] != unit:
                if len(rows) > 1:
                    yield rows
                unit, rows = row[0], []
            rows.append(row[1:])
    if len(rows) > 1:
        yield rows


def numbers_of(labels: list[bytes]) -> np.ndarray:
    number: dict[bytes, int] = {}
    return np.array([number.setdefault(x, len(number)) for x in labels])


def _compare(percent: int):
    """Of the members of a unit those that may link with a member of another component, with a component for all such."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for rows in by_unit(batches, ("n", "side", "cls", "label", "bits")):
            rows.sort(key=lambda r: r[0])
            n, side = (np.array([r[k] for r in rows]) for k in (0, 1))
            label = numbers_of([r[3] for r in rows])
            group, met = np.arange(label.max() + 1), np.zeros(len(rows), bool)
            for i, o in passing(n, side, label, [np.frombuffer(r[4], np.uint64) for r in rows], percent):
                met[i] = met[o] = True
                for g in set(group[label[o]].tolist()) - {group[label[i]]}:
                    group[group == g] = group[label[i]]
            name = {int(label[i]): r[3] for i, r in enumerate(rows)}
            told = [(rows[i][2], rows[i][3], name[int(group[label[i]])]) for i in np.flatnonzero(met).tolist()]
            yield pa.RecordBatch.from_arrays([pa.array([x[k] for x in told], pa.binary()) for k in range(3)], names=["cls", "label", "root"])

    return run


def _settle(percent: int):
    """Links between members of different components in a unit, verified on the whole sets, as many as are needed."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for rows in by_unit(batches, ("side", "cls", "label", "text")):
            whole: list[np.ndarray] = [s for _, s in sets_in(pa.array([r[3] for r in rows], pa.string()))]
            # another text may stand under a repeated id
            known = sorted((len(s), k) for k, s in enumerate(whole) if len(s) and digest(s) == rows[k][1])
            rows, whole = [rows[k][:3] for _, k in known], [whole[k] for _, k in known]
            if not rows:
                continue
            n, side = np.array([len(s) for s in whole]), np.array([r[0] for r in rows])
            label = numbers_of([r[2] for r in rows])
            a, b = [], []
            for i, o in passing(n, side, label, [np.frombuffer(bitmap(s), np.uint64) for s in whole], percent):
                for j in o.tolist():
                    if label[i] != label[j] and linked(whole[i], whole[j], percent):
                        a.append(rows[i][1])
                        b.append(rows[j][1])
                        label[label == label[j]] = label[i]
            yield pa.RecordBatch.from_arrays([pa.array(a, pa.binary()), pa.array(b, pa.binary())], names=["a", "b"])

    return run


PAIR = "a binary, b binary"


def links_of(pairs: DataFrame, classes: DataFrame, rows: DataFrame, percent: int) -> DataFrame:
    """The pairs of classes, by digest, whose whole sets link. Every text goes once to each head it is paired with."""
    stars = pairs.groupBy("a").agg(F.ceil(F.count(F.lit(1)) / STAR).cast("int").alias("ways"))
    members = pairs.join(stars, "a").select(F.col("a").alias("head"), F.expr("pmod(xxhash64(b), ways)").cast("int").alias("salt"), F.col("b").alias("cls"))
    heads = stars.select(F.col("a").alias("head"), F.explode(F.sequence(F.lit(0), F.col("ways") - 1)).alias("salt"), F.col("a").alias("cls"))
    sent = cut(members.unionByName(heads).join(classes.select("cls", F.col("first").alias("of")), "cls"))
    told = rows.select("id", "text").join(few(sent, FEW_TEXTS), F.col("id").eqNullSafe(F.col("of"))).select("head", "salt", "cls", "text")
    order = ["head", "salt", F.col("cls") != F.col("head")]
    dealt = told.repartition("head", "salt").sortWithinPartitions(*order).select("head", "cls", "text")
    return cut(dealt.mapInArrow(_verify(percent), PAIR).distinct())


def components(links: DataFrame, a: str = "a", b: str = "b") -> DataFrame:
    """``node, label`` for every linked node: the least node of its component, by alternating stars."""
    edges = cut(links.select(F.greatest(a, b).alias("u"), F.least(a, b).alias("v")).where("u <> v").distinct())

    def state(e: DataFrame):
        return e.agg(F.count(F.lit(1)), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).head()

    before = state(edges)
    while before[0]:
        both = edges.unionByName(edges.select(F.col("v").alias("u"), F.col("u").alias("v")))
        least = both.groupBy("u").agg(F.least(F.min("v"), F.col("u")).alias("m"))
        large = both.where("v > u").join(least, "u").select(F.col("v").alias("u"), F.col("m").alias("v"))
        large = large.where("u <> v").distinct()
        lower = large.groupBy("u").agg(F.min("v").alias("m"))
        small = large.join(lower, "u").select(F.explode(F.array(F.col("u"), F.col("v"))).alias("u"), F.col("m").alias("v"))
        edges = cut(small.where("u <> v").distinct())
        now = state(edges)
        if now == before:
            break
        before = now
    roots = edges.select(F.col("v").alias("node"), F.col("v").alias("label")).distinct()
    return cut(edges.select(F.col("u").alias("node"), F.col("v").alias("label")).unionByName(roots))


def sets_table(docs: DataFrame, id_col: str, text_col: str) -> tuple[DataFrame, DataFrame, tuple[np.ndarray, np.ndarray], float]:
    """Rows ``id, th, text``; the same described; frequent hashes with their counts as powers of two; their share."""
    rows = texts(docs, id_col, text_col).select("id", F.xxhash64("text").alias("th"), "text")
    kind = rows.schema["id"].dataType.simpleString()
    all_ = cut(rows.mapInArrow(_describe, f"id {kind}, {DESCRIBED}"))
    often = all_.where("h IS NOT NULL").groupBy("h").agg(F.sum("times").alias("times")).where(F.col("times") >= FREQUENT)
    found = often.orderBy(F.desc("times"), "h").limit(KNOWN).toPandas()
    h, times = found["h"].to_numpy(np.int64).view(U), found["times"].to_numpy(np.int64)
    order = np.argsort(h)
    level = np.array([int(t).bit_length() for t in times[order]], np.int64)
    return rows, all_.where("h IS NULL").drop("h", "times"), (h[order], level), float(times.sum())


def units_of(member: DataFrame, block: int) -> DataFrame:
    """``unit, side, cls, label`` of rows ``bucket, cls, label``: blocks of buckets in which components meet, by pairs.

    Side 0 of a unit is a block with itself, sides 1 and 2 are different blocks.
    """
    sizes = member.groupBy("bucket", "label").agg(F.count(F.lit(1)).alias("own"))
    mixed = sizes.groupBy("bucket").agg(F.sum("own").alias("all"), F.count(F.lit(1)).alias("labels")).where("labels > 1").drop("labels")
    sizes = sizes.join(mixed, "bucket")
    # a component that fills several blocks has them for itself, the others share theirs
    alone = F.col("own") > block
    shared = F.pmod(F.xxhash64("label"), F.ceil(F.col("all") / block))
    place = F.when(alone, F.xxhash64("label", F.pmod(F.xxhash64("cls"), F.ceil(F.col("own") / block)))).otherwise(shared)
    placed = member.join(sizes, ["bucket", "label"]).select("bucket", "cls", "label", place.alias("block"), F.when(alone, F.col("label")).alias("sole"))
    held = placed.select("bucket", "block", "sole").distinct()
    other = held.select("bucket", F.col("block").alias("to"), F.col("sole").alias("sole_to"))
    units = held.join(other, "bucket").where("block <= to AND (sole IS NULL OR sole_to IS NULL OR sole <> sole_to)")
    side = F.when(F.col("block") == F.col("to"), F.array(F.struct("block", F.lit(0).alias("side")))).otherwise(
        F.array(F.struct("block", F.lit(1).alias("side")), F.struct(F.col("to").alias("block"), F.lit(2).alias("side")))
    )
    units = units.select("bucket", F.xxhash64("bucket", "block", "to").alias("unit"), F.explode(side).alias("at")).select("bucket", "at.block", "unit", "at.side")
    return placed.join(units, ["bucket", "block"]).select("unit", "side", "cls", "label")


def across(blocks: DataFrame, classes: DataFrame, rows: DataFrame, labels: DataFrame, percent: int) -> DataFrame:
    """Links between components that meet in buckets, enough of them to join what is linked.

    Bitmaps tell which members may link with others; they and the components that they may join form groups. In
    these, each member's text is read once for each block that it is compared with.
    """
    member = blocks.where("NOT whole OR size(members) > 2").select("bucket", F.explode("members").alias("node"))
    known = classes.select("node", "cls").join(labels.withColumnRenamed("node", "cls"), "cls", "left")
    member = cut(member.join(known.select("node", "cls", F.coalesce("label", "cls").alias("label")), "node").drop("node"))
    units = units_of(member, BLOCK).join(classes.select("cls", "n", "bits"), "cls")
    dealt = units.repartition("unit").sortWithinPartitions("unit").select("unit", "n", "side", "cls", "label", "bits")
    met = cut(dealt.mapInArrow(_compare(percent), "cls binary, label binary, root binary").distinct())
    groups = components(met.select(F.col("label").alias("a"), F.col("root").alias("b")))
    member = met.select("cls", "label").distinct().join(groups.select(F.col("node").alias("label"), F.col("label").alias("bucket")), "label")
    sent = cut(units_of(cut(member), SETTLED).join(classes.select("cls", F.col("first").alias("of")), "cls"))
    told = rows.select("id", "text").join(few(sent, FEW_TEXTS), F.col("id").eqNullSafe(F.col("of")))
    dealt = told.repartition("unit").sortWithinPartitions("unit").select("unit", "side", "cls", "label", "text")
    return cut(dealt.mapInArrow(_settle(percent), PAIR))


def star_pairs(blocks: DataFrame) -> DataFrame:
    """``a, b``: the smallest member of a bucket with each other one."""
    whole = blocks.where("whole").select(F.col("members")[0].alias("a"), F.explode(F.slice("members", F.lit(2), F.size("members"))).alias("b"))
    parts = blocks.where("NOT whole")
    heads = parts.groupBy("bucket").agg(F.min(F.col("members")[0]).alias("a"))
    spread = parts.join(heads, "bucket").select("a", F.explode("members").alias("b")).where("a <> b")
    return whole.unionByName(spread).distinct()


def joined(docs: DataFrame, percent: int, id_col: str, text_col: str) -> DataFrame:
    """``id, th, n, cls, label, first, component`` for every row."""
    spark = docs.sparkSession
    lean(spark)
    rows, described, frequent, often = sets_table(docs, id_col, text_col)
    classes = described.where("cls IS NOT NULL").groupBy("cls").agg(
        F.min("id").alias("first"), F.min("n").alias("n"), F.min("node").alias("node"), F.max("bits").alias("bits")
    )
    classes = cut(classes)
    total = classes.agg(F.sum("n")).head()[0] or 0
    bands = Bands(percent, min(1.0, often / max(1, total)))
    shuffle = int(spark.conf.get("spark.sql.shuffle.partitions"))
    groups = max(2 * shuffle, math.ceil(total * 0.5 / GROUP_ROWS))
    sent = spark.sparkContext.broadcast(frequent)
    emitted = rows.select("text").mapInArrow(_emit(bands, groups, sent), "spot int, rows binary")
    blocks = cut(emitted.groupBy("spot").applyInArrow(_meet(groups), FOUND).distinct())

    known = lambda x: classes.select(F.col("node").alias(x), F.col("cls").alias(f"cls_{x}"), F.col("n").alias(f"n_{x}"), F.col("bits").alias(f"bits_{x}"))
    near = star_pairs(blocks).join(known("a"), "a").join(known("b"), "b").where(F.least("n_a", "n_b") * 100 >= F.greatest("n_a", "n_b") * percent)
    near = near.select(F.col("cls_a").alias("a"), F.col("cls_b").alias("b"), "n_a", "n_b", "bits_a", "bits_b")
    first = cut(near.mapInArrow(_able(percent), PAIR))
    links = links_of(first, classes, rows, percent)
    labels = components(links)

    more = across(blocks, classes, rows, labels, percent)
    if more.head() is not None:
        labels = components(links.unionByName(more))

    # names: the least id of a class, and of all classes of a component
    named = classes.select("cls", "first").join(labels.withColumnRenamed("node", "cls"), "cls", "left").withColumn("label", F.coalesce("label", "cls"))
    least = named.groupBy("label").agg(F.min("first").alias("component"))
    named = named.join(least, "label").select("cls", "label", "first", "component")
    return described.join(named, "cls", "left").select("id", "th", "n", "cls", "label", "first", "component")


def join(docs: DataFrame, percent: int = PERCENT, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``id_col, n_shingles, class_id, component_id`` for every row; a class or component is named by its least id."""
    out = joined(docs, percent, id_col, text_col)
    own = F.when(F.col("cls").isNull(), F.col("id"))
    return out.select(
        F.col("id").alias(id_col), F.col("n").alias("n_shingles"), F.coalesce("first", own).alias("class_id"), F.coalesce("component", own).alias("component_id")
    )


def keep_one(docs: DataFrame, percent: int = PERCENT, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Of each component one row of ``docs``, in all its columns: that of the least id, then of the least text hash.

    Rows without words are not compared: all of them stay.
    """
    rows = joined(docs, percent, id_col, text_col).where("cls IS NOT NULL").select("id", "th", "label")
    keys = cut(rows.groupBy("label", "id", "th").agg(F.count(F.lit(1)).alias("times")))
    rank = F.struct(F.col("id").isNull().alias("none"), F.col("id").alias("id"), F.col("th").alias("th"))
    kept = keys.groupBy("label").agg(F.min(rank).alias("kept"))
    keys = keys.join(kept, "label").withColumn("stays", F.col("id").eqNullSafe(F.col("kept.id")) & (F.col("th") == F.col("kept.th")))
    out = cut(keys.where("NOT stays OR times > 1").select(F.col("id").alias("_id"), F.col("th").alias("_th"), "stays"))
    own = lambda: (docs[id_col].eqNullSafe(F.col("_id"))) & (F.xxhash64(F.coalesce(docs[text_col], F.lit(""))) == F.col("_th"))
    once = docs.join(few(out), own(), "left_anti")
    several = out.where("stays")
    if several.head() is None:
        return once
    # rows repeated as a whole, or with one id and text: any one of them
    again = docs.join(few(several), own())
    return once.unionByName(again.dropDuplicates(["_id", "_th"]).drop("_id", "_th", "stays"))
