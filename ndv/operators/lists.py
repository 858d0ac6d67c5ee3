"""Sparse lists reduced by each task, before anything is shuffled.

Rows come in buffers. Of a group's items in a buffer, one is kept for each index. A group whose items cannot fit into
the budget, by their number alone, becomes registers there and stays so for the rest of the task.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import types as T

from ndv.operators import sketch
from ndv.spec import SketchSpec

#: Rows of a buffer, and groups whose registers a task holds.
BUFFER_ROWS, HELD_GROUPS = 500_000, 2000
#: Groups of a buffer up to which they are looked up among those held.
LOOKED_UP = 20_000


def index_of(items: np.ndarray, spec: SketchSpec) -> np.ndarray:
    u = items.view(np.uint64)
    return sketch.sparse_index(u).astype(np.int64) if spec.sparse == "code" else (u >> np.uint64(6)).astype(np.int64)


def registers_of(items: np.ndarray, spec: SketchSpec) -> tuple[np.ndarray, np.ndarray]:
    """(index, rank) at p."""
    if spec.sparse == "code":
        return sketch.decode(items.view(np.uint64), spec.p, spec.p_sparse)
    index, rank, more = index_of(items, spec), items & 63, spec.list_p - spec.p
    if not more:
        return index, rank
    low = (index & ((1 << more) - 1)).astype(np.uint64)
    return index >> more, np.where(low == 0, rank + more, sketch.ranks(low, more))


def numbered(table: pa.Table, by: list[str]) -> np.ndarray:
    """A number for each row's group."""
    number = np.zeros(table.num_rows, np.int64)
    for c in by:
        own = table.column(c).combine_chunks().dictionary_encode(null_encoding="encode")
        own = own.combine_chunks() if isinstance(own, pa.ChunkedArray) else own
        number = number * max(1, len(own.dictionary)) + own.indices.to_numpy(zero_copy_only=False)
        number = np.unique(number, return_inverse=True)[1]
    return number


def reduce(items: DataFrame, by: list[str], spec: SketchSpec, buffer_rows: int = BUFFER_ROWS, held_groups: int = HELD_GROUPS) -> DataFrame:
    """``by..., _i, code`` of ``by..., code``: items with their index, or -1 - idx and a rank for registers."""
    from ndv.operators.distinct import item_bits

    schema = T.StructType([items.schema[c] for c in by] + [T.StructField("_i", T.LongType()), T.StructField("code", T.LongType())])
    most = spec.budget_bits // item_bits(spec)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: dict[tuple, np.ndarray] = {}
        waiting, size, kinds = [], 0, []

        def out(columns: list[pa.Array], index: np.ndarray, code: np.ndarray) -> Iterator[pa.RecordBatch]:
            names = [*by, "_i", "code"]
            yield from pa.Table.from_arrays([*columns, pa.array(index), pa.array(code)], names=names).to_batches(max_chunksize=100_000)

        def hand_on() -> Iterator[pa.RecordBatch]:
            for key, registers in held.items():
                at = np.flatnonzero(registers)
                columns = [pa.array([v] * len(at), t) for v, t in zip(key, kinds, strict=True)]
                yield from out(columns, -1 - at.astype(np.int64), registers[at].astype(np.int64))
            held.clear()

        def empty() -> Iterator[pa.RecordBatch]:
            table = pa.Table.from_batches(waiting)
            waiting.clear()
            group, code = numbered(table, by), table.column("code").to_numpy()
            index = index_of(code, spec)
            order = np.lexsort((code, index, group))
            g, i = group[order], index[order]
            last = np.append((g[1:] != g[:-1]) | (i[1:] != i[:-1]), True)
            order, g = order[last], g[last]
            start = np.concatenate([[0], np.flatnonzero(g[1:] != g[:-1]) + 1])
            many = np.diff(np.append(start, len(g))) > most
            key_of = lambda k: tuple(table.column(c)[int(order[start[k]])].as_py() for c in by)
            if held and len(start) <= LOOKED_UP:
                many |= np.array([key_of(k) in held for k in range(len(start))])
            for k in np.flatnonzero(many).tolist():
                mine = code[order[start[k] : start[k + 1] if k + 1 < len(start) else len(order)]]
                at, rank = registers_of(mine, spec)
                np.maximum.at(held.setdefault(key_of(k), np.zeros(spec.m, np.uint8)), at, rank.astype(np.uint8))
            rest = order[~np.repeat(many, np.diff(np.append(start, len(g))))]
            if len(rest):
                yield from out([table.column(c).combine_chunks().take(pa.array(rest)) for c in by], index[rest], code[rest])
            if len(held) > held_groups:
                yield from hand_on()

        for batch in batches:
            kinds = [batch.schema.field(c).type for c in by]
            waiting.append(batch)
            size += batch.num_rows
            if size >= buffer_rows:
                yield from empty()
                size = 0
        if size:
            yield from empty()
        yield from hand_on()

    return items.select(*by, "code").mapInArrow(run, schema)
