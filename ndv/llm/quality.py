"""Quality scores by nearest-neighbour voting in a latent-semantic space.

A text's terms are its words, hashed into ``WORDS`` cells, the pairs of adjacent character kinds (letters by case,
digits, space, line ends, groups of punctuation) and measures of repetition among its words. Their square-rooted shares,
weighted by how unevenly the sample uses them, are projected onto the leading singular directions of a bounded sample
of labelled texts. The sample's vectors and labels are broadcast (``SAMPLE_ROWS`` rows at most); every text gets exact
cosines with all of them, block by block, and the labels of its nearest ones vote by similarity. How many vote is
chosen from ``NEIGHBOURS`` by leaving each text of the sample out in turn; of equally good numbers the largest.

Only the text enters a score. Labels come only from rows for which ``is_held_out`` is false.

Defined results: a null text is empty; an empty text has a vector of its own (it has no terms but "empty"); of
repeated labels of one id the mean counts, from 0.5 on as 1; without any usable label every score is 0.5; ties
between neighbours go to the one first in the sample, which is ordered by id hash; repeated rows are scored each; an
empty table gives an empty result; ``score`` returns id and score only, ``keep`` all columns of the input.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ndv.llm.common import texts

SAMPLE_ROWS = 4000
NEIGHBOURS = (3, 5, 9, 15)
DIMENSIONS = 48
CUTOFF = 0.7
#: Cells of words, and how much they weigh beside the other terms. These and the constants below were checked on labelled
#: rows that are not held out: 10000 of check_s outside a sample of 4000 of them, without an error at any of the values tried.
WORDS, WORD_WEIGHT = 256, 0.1
#: Words added to a text's length where the share of repeated ones is taken.
SHORT_WORDS = 12
#: Power of the similarity in a vote.
SHARPNESS = 8
ROWS_AT_ONCE = 128

# fixed values: kinds of bytes
KINDS = ["abcdefghijklmnopqrstuvwxyz", "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "0123456789", " \t", "\n\r\v\f", ".", ",", "!?", "|", "-_:;'\"()", "#$%&*@^~=+<>[]{}/\\`"]
OTHER, LETTER = len(KINDS), len(KINDS) + 1
N_KINDS = len(KINDS) + 2
KIND = np.full(256, OTHER, np.intp)
for _k, _chars in enumerate(KINDS):
    KIND[np.frombuffer(_chars.encode(), np.uint8)] = _k
KIND[128:] = LETTER
PAIRS = N_KINDS * N_KINDS
#: Measures of repetition, and whether the text is empty.
EXTRA = 5
OTHERS = PAIRS + EXTRA
WIDTH = OTHERS + WORDS


def terms(text: str | None) -> np.ndarray:
    """Square-rooted shares of the terms of a whole text."""
    out = np.zeros(WIDTH)
    data = (text or "").encode("utf-8", "surrogatepass")
    words = data.lower().split()
    if not words:
        out[OTHERS - 1] = 1.0
        return out
    kinds = KIND[np.frombuffer(data, np.uint8)]
    if len(kinds) > 1:
        out[:PAIRS] = np.bincount(kinds[:-1] * N_KINDS + kinds[1:], minlength=PAIRS)
        out[:PAIRS] = np.sqrt(out[:PAIRS] / (len(kinds) - 1))
    n = len(words)
    lines = data.split(b"\n")
    # a few repeated words of a short text say little, so shares are taken of a somewhat longer one
    out[PAIRS] = sum(map(bytes.__eq__, words, words[1:])) / (n + SHORT_WORDS)
    out[PAIRS + 1] = (n - len(set(words))) / (n + SHORT_WORDS)
    # among pairs of words natural prose repeats little, however long it is
    out[PAIRS + 2] = (n - 1 - len(set(zip(words, words[1:], strict=False)))) / (n + SHORT_WORDS)
    out[PAIRS + 3] = (len(lines) - len(set(lines))) / (len(lines) + 1)
    out[PAIRS:OTHERS] = np.sqrt(out[PAIRS:OTHERS])
    out[OTHERS:] = np.sqrt(np.bincount([zlib.crc32(w) % WORDS for w in words], minlength=WORDS) / n)
    return out


@dataclass
class Model:
    """What is broadcast: term weights, directions, and the sample's unit vectors with their labels."""

    weights: np.ndarray
    directions: np.ndarray
    vectors: np.ndarray
    labels: np.ndarray
    neighbours: int = NEIGHBOURS[-1]

    def place(self, rows: np.ndarray) -> np.ndarray:
        out = (rows * self.weights) @ self.directions
        return out / np.maximum(np.linalg.norm(out, axis=1, keepdims=True), 1e-12)

    def votes(self, cosines: np.ndarray, neighbours: int) -> np.ndarray:
        """Share of the votes for label 1, weighted by cosine, among the nearest of the sample."""
        k = max(1, min(neighbours, len(self.labels)))
        if k < len(self.labels):
            least = -np.partition(-cosines, k - 1, axis=1)[:, k - 1 : k]
            above, level = cosines > least, cosines == least
            chosen = above | (level & (np.cumsum(level, axis=1) <= k - above.sum(1, keepdims=True)))
        else:
            chosen = np.ones(cosines.shape, bool)
        votes = np.where(chosen, np.maximum(cosines, 0.0) ** SHARPNESS + 1e-9, 0.0)
        return votes @ self.labels / votes.sum(1)

    def score(self, rows: np.ndarray, neighbours: int | None = None) -> np.ndarray:
        if not len(self.labels):
            return np.full(len(rows), 0.5)
        return self.votes(np.round(self.place(rows) @ self.vectors.T, 9), neighbours or self.neighbours)

    def choose(self) -> int:
        """The number of voters with the fewest errors when each text of the sample is left out; the largest of equals."""
        errors = dict.fromkeys(NEIGHBOURS, 0)
        for k in range(0, len(self.labels), 500):
            cosines = np.round(self.vectors[k : k + 500] @ self.vectors.T, 9)
            cosines[np.arange(len(cosines)), np.arange(k, k + len(cosines))] = -2.0  # itself
            for n in NEIGHBOURS:
                wrong = (self.votes(cosines, n) >= CUTOFF) != (self.labels[k : k + 500] >= 0.5)
                errors[n] += int(wrong.sum())
        return min(NEIGHBOURS, key=lambda n: (errors[n], -n))


def is_held_out(id_: Column) -> Column:
    return F.coalesce(F.crc32(id_.cast("string").cast("binary")) % 4 == 2, F.lit(False))


def fit(
    docs: DataFrame,
    labels: DataFrame,
    sample_rows: int = SAMPLE_ROWS,
    dimensions: int = DIMENSIONS,
    id_col: str = "doc_id",
    text_col: str = "text",
    label_col: str = "quality",
) -> Model:
    """Learn from at most ``sample_rows`` labelled texts, those whose ids hash lowest."""
    known = (
        labels.select(F.col(id_col).alias("id"), F.col(label_col).alias("label"))
        .where(F.col("id").isNotNull() & F.col("label").isNotNull() & ~is_held_out(F.col("id")))
        .groupBy("id")
        .agg((F.avg("label") >= 0.5).cast("int").alias("label"))
        .orderBy(F.xxhash64("id"), "id")
        .limit(sample_rows)
    )
    sample = texts(docs, id_col, text_col).join(F.broadcast(known), "id").dropDuplicates(["id"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            rows = [terms(x.as_py()).astype("<f8").tobytes() for x in batch.column("text")]
            yield pa.RecordBatch.from_arrays([batch.column("id"), batch.column("label"), pa.array(rows, pa.binary())], names=["id", "label", "terms"])

    kind = sample.schema["id"].dataType.simpleString()
    found = sample.select("id", "label", "text").mapInArrow(run, f"id {kind}, label int, terms binary")
    rows = found.orderBy(F.xxhash64("id"), "id").limit(sample_rows).collect()  # bounded by sample_rows
    if not rows:
        return Model(np.ones(WIDTH), np.zeros((WIDTH, 1)), np.zeros((0, 1)), np.zeros(0))
    given = np.stack([np.frombuffer(r["terms"], "<f8") for r in rows])
    labels_ = np.array([r["label"] for r in rows], float)
    used = (given > 0).sum(0)
    weights = np.log((1 + len(given)) / (1 + used)) + 1
    weights[OTHERS:] *= WORD_WEIGHT
    _, _, directions = np.linalg.svd(given * weights, full_matrices=False)
    model = Model(weights, directions[:dimensions].T.copy(), np.zeros((0, 1)), labels_)
    model.vectors = model.place(given)
    model.neighbours = model.choose()
    return model


def _scores(rows: DataFrame, model: Model, neighbours: int | None, keep_from: float | None) -> DataFrame:
    """Scores of all rows, or, with ``keep_from``, the rows that reach it, in all their columns."""
    shared = rows.sparkSession.sparkContext.broadcast(model)
    at = rows.columns.index("text")
    schema = rows.schema if keep_from is not None else f"id {rows.schema['id'].dataType.simpleString()}, score double"

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        m = shared.value
        for batch in batches:
            scores = np.empty(batch.num_rows)
            for k in range(0, batch.num_rows, ROWS_AT_ONCE):
                part = np.stack([terms(x.as_py()) for x in batch.column(at).slice(k, ROWS_AT_ONCE)])
                scores[k : k + len(part)] = m.score(part, neighbours)
            scores = np.clip(np.round(scores, 6), 0.0, 1.0)
            if keep_from is not None:
                yield batch.filter(pa.array(scores >= keep_from))
            else:
                yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(scores)], names=["id", "score"])

    return rows.mapInArrow(run, schema)


def score(docs: DataFrame, model: Model, neighbours: int | None = None, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``id_col, score`` for every row."""
    return _scores(texts(docs, id_col, text_col), model, neighbours, None).withColumnRenamed("id", id_col)


def keep(docs: DataFrame, model: Model, cutoff: float = CUTOFF, neighbours: int | None = None) -> DataFrame:
    """The rows of ``docs``, with a column ``text``, whose score reaches the cutoff."""
    return _scores(docs, model, neighbours, cutoff)
