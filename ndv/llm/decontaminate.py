"""Benchmark decontamination by SimHash windows, multi-index Hamming search and exact verification.

Words are runs of non-white-space in ASCII lower case, a shingle is five words in a row. A document is contaminated
by an item if a window with as many words as the item has a weighted-shingle similarity (multiset Jaccard) of at
least ``similarity`` with it. Of a document with fewer words than the item, the whole is the only window.

A window that shares no shingle with an item has similarity 0, so only windows over such a shared shingle are
fingerprinted, and compared with the items of their size that hold one of the document's shared shingles. Each window gets
a 256-bit SimHash of its shingles, in eight blocks of 32 bits. Fingerprints within ``radius`` bits are within
``radius // 8`` bits in one block at least: blocks tell candidates, which are held to the radius and then verified
exactly. Of unrelated fingerprints, 3 in 100 pass the blocks. The radius is more than four deviations above the distance
that the least similarity leads one to expect: of windows right at the limit, about 1 in 100 000 is beyond it.

Items are broadcast in parts of at most ``PART_BYTES`` of text, which take about 60 times that in a worker.

Defined results: null texts are empty and never contaminated; items without text or with fewer than five words have
no shingle and contaminate nothing; of equally similar windows the first counts; repeated rows and items are
reported each; empty tables give empty results; ``find`` returns its own columns, ``clean`` all columns of the input.
"""

from __future__ import annotations

import math
from collections import Counter
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ndv.llm.common import texts

SHINGLE = 5
SIMILARITY = 0.75
#: Fingerprints of so many 64-bit words; the radius and the blocks count bits of all of them.
WORDS, RADIUS, BLOCKS = 4, 70, 8
PART_BYTES = 4_000_000
#: Windows that are compared at once.
WINDOWS = 4096
BITS = np.arange(64, dtype=np.uint64)


def words_of(text: str | None) -> list[bytes]:
    return (text or "").encode("utf-8", "surrogatepass").lower().split()


def shingles_of(words: list[bytes]) -> Iterator[tuple[bytes, ...]]:
    return zip(*(words[i:] for i in range(SHINGLE)), strict=False)


def signs(shingles: list[tuple[bytes, ...]]) -> np.ndarray:
    """A row of signs for each shingle, one for each bit of a fingerprint."""
    hashes = np.array([[xxhash.xxh64_intdigest(t, seed) for seed in range(WORDS)] for t in map(b" ".join, shingles)], np.uint64).reshape(-1, WORDS)
    return (((hashes[:, :, None] >> BITS) & np.uint64(1)).astype(np.int32) * 2 - 1).reshape(-1, 64 * WORDS)


def packed(sums: np.ndarray) -> np.ndarray:
    """Fingerprints of rows of sums, ``WORDS`` numbers each."""
    return ((sums.reshape(-1, WORDS, 64) > 0).astype(np.uint64) << BITS).sum(2, dtype=np.uint64)


def weighted_jaccard(a: Counter, b: Counter) -> float:
    common = sum((a & b).values())
    total = sum(a.values()) + sum(b.values()) - common
    return common / total if total else 0.0


class Items:
    """A part of the benchmark with its shingles and its multi-index."""

    def __init__(self, rows: list[tuple[object, str | None]], radius: int):
        self.radius = radius
        kept = [(i, w) for i, t in rows if len(w := words_of(t)) >= SHINGLE]
        self.ids = [i for i, _ in kept]
        self.sizes = np.array([len(w) for _, w in kept], np.int64)
        self.counts = [Counter(shingles_of(w)) for _, w in kept]
        #: by shingle, the items that hold it, by their size
        self.holding: dict[tuple[bytes, ...], dict[int, list[int]]] = {}
        for i, (c, n) in enumerate(zip(self.counts, self.sizes.tolist(), strict=True)):
            for s in c:
                self.holding.setdefault(s, {}).setdefault(n, []).append(i)
        self.prints = packed(np.array([signs(list(shingles_of(w))).sum(0) for _, w in kept]).reshape(-1, 64 * WORDS))

    def candidates(self, prints: np.ndarray, among: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(window, item) within the radius, among some items."""
        windows, items = [], []
        for k in range(0, len(prints), WINDOWS):
            apart = np.bitwise_count((prints[k : k + WINDOWS, None, :] ^ self.prints[among]).view(np.uint32))
            near = (apart <= self.radius // BLOCKS).any(2)
            window, item = np.nonzero(near)
            within = apart[window, item].sum(1, dtype=np.int64) <= self.radius
            windows.append(window[within] + k)
            items.append(among[item[within]])
        return np.concatenate(windows), np.concatenate(items)

    def find(self, text: str | None, similarity: float, first: bool = False) -> list[tuple[object, float, int, int]]:
        """(item id, similarity, first word, words) of the best window for each item; with ``first``, of any one."""
        words = words_of(text)
        if len(words) < SHINGLE or self.holding.keys().isdisjoint(shingles_of(words)):
            return []
        starts: dict[int, set[int]] = {}
        among: dict[int, set[int]] = {}
        for p, s in enumerate(shingles_of(words)):
            for n, held in self.holding.get(s, {}).items():
                starts.setdefault(n, set()).update(range(max(0, p + SHINGLE - n), min(p, len(words) - n) + 1))
                among.setdefault(n, set()).update(held)
        best: dict[int, tuple[float, int, int]] = {}
        for size in sorted(starts):
            n = min(size, len(words))
            if n < size:  # the whole document, if it has shingles enough
                at = [0] if (n - SHINGLE + 1) / (size - SHINGLE + 1) >= similarity else []
            else:
                at = sorted(starts[size])
            for run in runs(at):
                low, high = run[0], run[-1] + n
                local = list(shingles_of(words[low:high]))
                sums = np.concatenate([np.zeros((1, 64 * WORDS), np.int32), np.cumsum(signs(local), axis=0, dtype=np.int32)])
                begin = np.array(run) - low
                prints = packed(sums[begin + n - SHINGLE + 1] - sums[begin])
                for w, i in zip(*(x.tolist() for x in self.candidates(prints, np.array(sorted(among[size])))), strict=True):
                    b = begin[w]
                    share = weighted_jaccard(Counter(local[b : b + n - SHINGLE + 1]), self.counts[i])
                    if share >= similarity and share > best.get(i, (0.0, 0, 0))[0]:
                        best[i] = (share, run[w], n)
                        if first:
                            return [(self.ids[i], share, run[w], n)]
        return [(self.ids[i], *found) for i, found in sorted(best.items())]


def runs(at: list[int]) -> Iterator[list[int]]:
    """Ascending numbers, cut where two are not neighbours."""
    begin = 0
    for k in range(1, len(at) + 1):
        if k == len(at) or at[k] != at[k - 1] + 1:
            yield at[begin:k]
            begin = k


def parts_of(items: DataFrame, id_col: str, text_col: str, radius: int, part_bytes: int) -> Iterator[Items]:
    """The benchmark in parts of bounded size."""
    rows = texts(items, id_col, text_col)
    size = rows.agg(F.sum(F.octet_length("text") + 16)).head()[0] or 0
    n = max(1, math.ceil(2 * size / part_bytes)) if size > part_bytes else 1
    for k in range(n):
        part = rows.where(F.pmod(F.xxhash64("id", "text"), F.lit(n)) == k) if n > 1 else rows
        yield Items(sorted(map(tuple, part.collect()), key=repr), radius)


def find(
    docs: DataFrame,
    items: DataFrame,
    similarity: float = SIMILARITY,
    radius: int = RADIUS,
    id_col: str = "doc_id",
    text_col: str = "text",
    item_col: str = "item_id",
    item_text_col: str = "text",
    part_bytes: int = PART_BYTES,
) -> DataFrame:
    """``id_col, item_col, similarity, first_word, n_words``: the best window of each contaminated row and item."""
    rows = texts(docs, id_col, text_col)
    kinds = [rows.schema["id"].dataType, items.schema[item_col].dataType]
    schema = f"id {kinds[0].simpleString()}, item {kinds[1].simpleString()}, similarity double, first_word long, n_words long"
    out = None
    for part in parts_of(items, item_col, item_text_col, radius, part_bytes):
        shared = docs.sparkSession.sparkContext.broadcast(part)

        def run(batches: Iterator[pa.RecordBatch], shared=shared) -> Iterator[pa.RecordBatch]:
            for batch in batches:
                found = [(batch.column(0)[i].as_py(), *x) for i in range(batch.num_rows) for x in shared.value.find(batch.column(1)[i].as_py(), similarity)]
                if found:
                    yield pa.RecordBatch.from_pandas(frame(found), preserve_index=False)

        hits = rows.mapInArrow(run, schema)
        out = hits if out is None else out.unionByName(hits)
    return out.withColumnRenamed("id", id_col).withColumnRenamed("item", item_col)


def frame(found: list[tuple]):
    import pandas as pd

    return pd.DataFrame(found, columns=["id", "item", "similarity", "first_word", "n_words"])


def clean(
    docs: DataFrame,
    items: DataFrame,
    similarity: float = SIMILARITY,
    radius: int = RADIUS,
    text_col: str = "text",
    item_col: str = "item_id",
    item_text_col: str = "text",
    part_bytes: int = PART_BYTES,
) -> DataFrame:
    """The rows of ``docs`` that no item contaminates, in all their columns."""
    at = docs.columns.index(text_col)
    for part in parts_of(items, item_col, item_text_col, radius, part_bytes):
        shared = docs.sparkSession.sparkContext.broadcast(part)

        def run(batches: Iterator[pa.RecordBatch], shared=shared) -> Iterator[pa.RecordBatch]:
            for batch in batches:
                kept = [not shared.value.find(x.as_py(), similarity, first=True) for x in batch.column(at)]
                yield batch.filter(pa.array(kept, pa.bool_()))

        docs = docs.mapInArrow(run, docs.schema)
    return docs
