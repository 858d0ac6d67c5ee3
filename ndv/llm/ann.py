"""Nearest neighbours by low-dimensional stable projections under a kd-tree, with a chi-square stopping test.

Vectors are projected onto a few Gaussian directions. For any vector at distance d, its squared projected distance
over d squared follows a chi-square law with as many degrees of freedom as directions. So projected neighbours are
visited in the order of their projected distance and verified by their exact distance, until the law says that a
closer vector would by now have appeared with probability ``sure``: the share of the law below (projected distance
still to come / k-th best distance) squared.

The upper levels of the tree come from a bounded sample (``SAMPLE_ROWS``) and deal all vectors to cells of about
``block_rows``; a cell that holds more, such as that of a vector with many copies, is dealt over several blocks by hash.
Every vector is in one block and every block's lower levels are built once. A query first visits its own cell. Its k-th
best distance there, by the same test, tells in which other cells a closer vector may still be; it is sent to those
only. Within a block, leaves are visited in the order of their boxes' projected distance, so neighbours come leaf by
leaf and not one by one: the test is applied before each leaf, to the nearest that its box could hold.

Defined results: vectors that are null, zero or hold null or non-finite components take no part; a query is compared
with the vectors of its own length; a query never finds its own id; ties go to the smaller id; repeated vectors are all
found; with fewer candidates than asked for, all are returned; an empty table gives an empty result; other columns are
left behind.
"""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ndv.llm.common import cut

DIRECTIONS = 8
SURE = 0.99
BLOCK_ROWS = 8192
#: Vectors from which the upper levels are made, and cells at most: the tree and the cells' boxes are broadcast.
SAMPLE_ROWS, MOST_CELLS = 16_384, 16_384
#: Queries that a block's tree answers at once.
QUERY_ROWS = 1024
LEAF_ROWS = 32
SEED = 2024


def chi_square_below(x: np.ndarray, directions: int) -> np.ndarray:
    """Share of the chi-square law below x, for an even number of degrees of freedom."""
    half = np.minimum(np.asarray(x, float) / 2, 700.0)
    terms = sum(half**j / math.factorial(j) for j in range(directions // 2))
    return 1.0 - np.exp(-half) * terms


def may_hold(gap: np.ndarray, worst: np.ndarray, sure: float, directions: int) -> np.ndarray:
    """Whether a box at a squared projected distance may still hold a vector nearer than ``worst``."""
    with np.errstate(divide="ignore", invalid="ignore"):
        ratio = np.where(np.isinf(worst) | (gap == 0), 0.0, gap / (worst * worst))
    return chi_square_below(ratio, directions) < sure


class Cells:
    """The upper levels of the tree: medians of a sample, and the boxes of what the cells hold."""

    def __init__(self, points: np.ndarray, cells: int):
        depth = max(0, math.ceil(math.log2(max(1, min(cells, len(points))))))
        self.depth, self.axis, self.at = depth, np.zeros(1 << depth, np.int64), np.full(1 << depth, np.inf)
        todo = [(1, points)]
        while todo:
            node, own = todo.pop()
            if node >= 1 << depth or not len(own):
                continue
            axis = int(np.argmax(own.max(0) - own.min(0)))
            self.axis[node], self.at[node] = axis, np.median(own[:, axis])
            right = own[:, axis] > self.at[node]
            todo += [(2 * node, own[~right]), (2 * node + 1, own[right])]
        self.names = np.zeros(0, np.int64)
        self.low = self.high = np.zeros((0, points.shape[1]))

    def of(self, points: np.ndarray) -> np.ndarray:
        """The cell of each point."""
        node = np.ones(len(points), np.int64)
        for _ in range(self.depth):
            node = 2 * node + (points[np.arange(len(points)), self.axis[node]] > self.at[node])
        return node

    def gaps(self, points: np.ndarray) -> np.ndarray:
        """Squared projected distance of each point to each cell's box."""
        out = np.zeros((len(points), len(self.names)))
        for axis in range(points.shape[1]):
            x = points[:, axis, None]
            out += np.maximum(0.0, np.maximum(self.low[:, axis] - x, x - self.high[:, axis])) ** 2
        return out


def directions_of(width: int, directions: int = DIRECTIONS, seed: int = SEED) -> np.ndarray:
    return np.random.default_rng(seed).standard_normal((width, directions))


def projected(vectors: list[np.ndarray], directions: int) -> np.ndarray:
    """Projections of vectors of any lengths."""
    out = np.zeros((len(vectors), directions))
    widths = np.array([len(v) for v in vectors], int)
    for width in np.unique(widths).tolist():
        at = np.flatnonzero(widths == width)
        out[at] = np.stack([vectors[i] for i in at]) @ directions_of(width, directions)
    return out


def leaves_of(points: np.ndarray, leaf_rows: int = LEAF_ROWS) -> list[np.ndarray]:
    """Row numbers of the leaves of a kd-tree: halves at the median of the widest direction."""
    todo, leaves = [np.arange(len(points))], []
    while todo:
        rows = todo.pop()
        if len(rows) <= leaf_rows:
            leaves.append(rows)
            continue
        own = points[rows]
        axis = int(np.argmax(own.max(0) - own.min(0)))
        half = np.argpartition(own[:, axis], len(rows) // 2)
        todo += [rows[half[: len(rows) // 2]], rows[half[len(rows) // 2 :]]]
    return leaves


def exact(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Euclidean distances of paired rows in double precision."""
    d = a - b
    return np.sqrt(np.einsum("...i,...i->...", d, d))


def search_block(
    ids: np.ndarray, vectors: np.ndarray, query_ids: np.ndarray, queries: np.ndarray, k: int, sure: float, directions: int, known: np.ndarray | None = None
) -> tuple[np.ndarray, np.ndarray]:
    """(ids, distances) of the k best of one block for each query; -1 and infinity where there are fewer.

    ``known``: the k-th best distance that each query has from elsewhere.
    """
    if len(queries) > QUERY_ROWS:
        parts = [slice(j, j + QUERY_ROWS) for j in range(0, len(queries), QUERY_ROWS)]
        found = [search_block(ids, vectors, query_ids[x], queries[x], k, sure, directions, None if known is None else known[x]) for x in parts]
        return np.concatenate([f[0] for f in found]), np.concatenate([f[1] for f in found])
    known = np.full(len(queries), np.inf) if known is None else known
    project = directions_of(vectors.shape[1], directions)
    points, asked = vectors @ project, queries @ project
    leaves = leaves_of(points)
    low = np.array([points[rows].min(0) for rows in leaves])
    high = np.array([points[rows].max(0) for rows in leaves])
    width = max(map(len, leaves))
    member = np.full((len(leaves), width), -1)
    for j, rows in enumerate(leaves):
        member[j, : len(rows)] = rows
    gap = np.zeros((len(queries), len(leaves)))
    for axis in range(points.shape[1]):
        x = asked[:, axis, None]
        gap += np.maximum(0.0, np.maximum(low[:, axis] - x, x - high[:, axis])) ** 2
    order = np.argsort(gap, axis=1)
    best_d = np.full((len(queries), k), np.inf)
    best_i = np.full((len(queries), k), -1, np.int64)
    active = np.arange(len(queries))
    for step in range(len(leaves)):
        leaf = order[active, step]
        going = may_hold(gap[active, leaf], np.minimum(best_d[active, -1], known[active]), sure, directions)
        active, leaf = active[going], leaf[going]
        if not len(active):
            break
        rows = member[leaf]
        found = exact(vectors[rows], queries[active, None, :])
        names = ids[rows]
        found[(rows < 0) | (names == query_ids[active, None])] = np.inf
        all_d = np.concatenate([best_d[active], found], axis=1)
        all_i = np.concatenate([best_i[active], np.where(np.isinf(found), -1, names)], axis=1)
        top = np.lexsort((all_i, all_d), axis=1)[:, :k]
        best_d[active] = np.take_along_axis(all_d, top, 1)
        best_i[active] = np.take_along_axis(all_i, top, 1)
    return best_i, best_d


def usable(df: DataFrame, id_col: str, vector_col: str) -> DataFrame:
    """``id, vector`` (doubles) of the rows that take part."""
    vector = F.col(vector_col).cast("array<double>")
    finite = F.forall("vector", lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) != float("inf")))
    return df.select(F.col(id_col).alias("id"), vector.alias("vector")).where(
        F.col("id").isNotNull() & F.col("vector").isNotNull() & finite & F.exists("vector", lambda x: x != 0.0)
    )


def nearest(
    vectors: DataFrame,
    queries: DataFrame,
    k: int = 10,
    id_col: str = "vec_id",
    vector_col: str = "embedding",
    sure: float = SURE,
    directions: int = DIRECTIONS,
    block_rows: int = BLOCK_ROWS,
    sample_rows: int = SAMPLE_ROWS,
) -> DataFrame:
    """``query_id, rank, id_col, score``: the k nearest vectors found for every query, nearest first."""
    if directions % 2:
        raise ValueError("an even number of directions is needed")
    index, asked = usable(vectors, id_col, vector_col), usable(queries, id_col, vector_col)
    kind = index.schema["id"].dataType.simpleString()

    def with_points(df: DataFrame) -> DataFrame:
        def run(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
            for pdf in frames:
                own = projected([np.asarray(v) for v in pdf["vector"]], directions)
                yield pdf.assign(width=[len(v) for v in pdf["vector"]], point=list(own))

        return cut(df.mapInPandas(run, f"id {kind}, vector array<double>, width int, point array<double>"))

    index, asked = with_points(index), with_points(asked)
    rows = index.count()
    sample = index.select("id", "point").orderBy(F.xxhash64("id"), "id").limit(sample_rows).select(*[F.col("point")[j] for j in range(directions)])
    points = sample.toPandas().to_numpy(float)  # bounded by sample_rows
    cells = Cells(points if len(points) else np.zeros((1, directions)), min(MOST_CELLS, math.ceil(rows / block_rows)))
    cell = F.pandas_udf(lambda p: pd.Series(cells.of(np.stack(p.to_numpy())) if len(p) else [], dtype="int64"), "long")
    index, asked = index.withColumn("cell", cell("point")), asked.withColumn("cell", cell("point"))
    ends = [f(F.col("point")[j]).alias(f"{name}{j}") for j in range(directions) for name, f in (("low", F.min), ("high", F.max))]
    boxes = index.groupBy("width", "cell").agg(F.count(F.lit(1)).alias("rows"), *ends).toPandas()  # at most MOST_CELLS by length
    blocks = {(w, c): math.ceil(n / block_rows) for w, c, n in zip(boxes["width"].tolist(), boxes["cell"].tolist(), boxes["rows"].tolist(), strict=True)}
    many = [(w, c, n) for (w, c), n in blocks.items() if n > 1]
    spread = F.broadcast(vectors.sparkSession.createDataFrame(many, "width int, cell long, blocks int"))
    index = index.join(spread, ["width", "cell"], "left").select("id", "vector", "width", "cell", F.pmod(F.xxhash64("id"), F.coalesce("blocks", F.lit(1))).cast("int").alias("block"))
    key = ["width", "cell", "block"]

    def search(a: pd.DataFrame, b: pd.DataFrame) -> pd.DataFrame:
        if not len(a) or not len(b):
            return pd.DataFrame({"query_id": [], "id": [], "score": []}).astype({"query_id": "int64", "id": "int64"})
        a = a.sort_values("id", ignore_index=True)
        query_ids = b["id"].to_numpy()
        ids, far = search_block(a["id"].to_numpy(), np.stack(a["vector"].to_numpy()), query_ids, np.stack(b["vector"].to_numpy()), k, sure, directions, b["known"].to_numpy(float))
        kept = np.isfinite(far)
        return pd.DataFrame({"query_id": np.repeat(query_ids, k)[kept.ravel()], "id": ids[kept], "score": far[kept]})

    def answers(sent: DataFrame) -> DataFrame:
        found = index.groupBy(*key).cogroup(sent.groupBy(*key)).applyInPandas(search, f"query_id {kind}, id {kind}, score double")
        return cut(found)

    schema = f"id {kind}, vector array<double>, width int, cell long, block int, known double"
    own = asked.mapInPandas(sending(cells, blocks, None, sure, directions), schema)
    first = answers(own)
    worst = first.groupBy("query_id").agg(F.sort_array(F.collect_list("score")).alias("all")).select(F.col("query_id").alias("id"), F.get("all", F.lit(k - 1)).alias("known"))
    by_width = {w: boxes[boxes["width"] == w] for w in boxes["width"].unique().tolist()}
    named = {}
    for w, part in by_width.items():
        held = (part["cell"].to_numpy(), part[[f"low{j}" for j in range(directions)]].to_numpy(float), part[[f"high{j}" for j in range(directions)]].to_numpy(float))
        named[w] = held
    others = asked.join(worst, "id", "left").mapInPandas(sending(cells, blocks, named, sure, directions), schema)
    found = first.unionByName(answers(others)).dropDuplicates(["query_id", "id", "score"])
    nearest_first = Window.partitionBy("query_id").orderBy("score", "id")
    return (
        found.withColumn("rank", F.row_number().over(nearest_first))
        .where(F.col("rank") <= k)
        .select("query_id", "rank", F.col("id").alias(id_col), "score")
    )


def sending(cells: Cells, blocks: dict, boxes: dict | None, sure: float, directions: int):
    """A query's rows: one for each block of its own cell or, with the cells' boxes, of the others that may hold more."""

    def run(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for pdf in frames:
            known = pdf["known"].fillna(np.inf).to_numpy(float) if "known" in pdf else np.full(len(pdf), np.inf)
            rows: list[int] = []
            places: list[tuple] = []
            for w in pdf["width"].unique().tolist():
                at = np.flatnonzero(pdf["width"].to_numpy() == w)
                own = pdf["cell"].to_numpy()[at]
                if boxes is None:
                    chosen = [(i, c) for i, c in zip(at.tolist(), own.tolist(), strict=True)]
                elif w in boxes:
                    names, cells.low, cells.high = boxes[w]
                    cells.names = names
                    gap = cells.gaps(np.stack(pdf["point"].to_numpy()[at]))
                    may = may_hold(gap, known[at, None], sure, directions) & (names != own[:, None])
                    chosen = [(int(at[q]), int(names[j])) for q, j in zip(*np.nonzero(may), strict=True)]
                else:
                    chosen = []
                for i, c in chosen:
                    for block in range(blocks.get((w, c), 0)):
                        rows.append(i)
                        places.append((c, block))
            yield pd.DataFrame({
                "id": pdf["id"].to_numpy()[rows], "vector": pdf["vector"].to_numpy()[rows], "width": pdf["width"].to_numpy()[rows],
                "cell": np.array([c for c, _ in places], np.int64), "block": np.array([x for _, x in places], np.int32), "known": known[rows],
            })

    return run


def recall(found: DataFrame, exact_rows: DataFrame, id_col: str = "vec_id") -> DataFrame:
    """``recall``: share of the exact neighbours that were found."""
    hit = exact_rows.select("query_id", id_col).join(
        found.select("query_id", id_col, F.lit(1).alias("hit")), ["query_id", id_col], "left"
    )
    return hit.agg(F.avg(F.coalesce("hit", F.lit(0))).alias("recall"))
