"""Quality classifier: hashed word n-gram logistic regression, FTRL-proximal.

Tokens are words (letters and digits) and runs of other signs. Features are
hashed n-grams of the tokens' lower-cased surface (one and two tokens) and of
their shapes (two and three tokens): the form of a word's letters, the signs
themselves, or "as the token before". A document's vector is its share of each
feature times ``SCALE``; its score is the logistic of a sparse dot product.

The model is trained by one task on at most ``SAMPLE`` labelled documents
(a documented bound), in an order given by a hash, with per-coordinate rates.
Scores read the text alone.

Nulls: a null text counts as empty, whose score is that of the bias; a null
doc_id is scored, not held out and never learned from. Repeated rows are
scored each; an id with several labels takes the largest. Without labelled
rows the score is 0.5. Empty tables give empty results; other columns are
ignored by scores and kept by ``keep``.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from rankstream.llm.common import fold, training_texts
from rankstream.llm.textkernel import LOWER, SPACE, WORD, mix, prefix_sums, slices, span_hash

U = np.uint64
BITS = 18
SCALE = 10.0
SAMPLE = 8192
EPOCHS = 3
CUT = 0.7
FOLDS, HELD = 4, 2
_B = np.arange(256)
_UPPER, _LOWERCASE, _DIGIT = (_B >= 65) & (_B <= 90), (_B >= 97) & (_B <= 122), (_B >= 48) & (_B <= 57)
_CLASS = np.where(SPACE, 0, np.where(WORD, 1, 2)).astype(np.int8)


@dataclass
class Model:
    weights: np.ndarray
    bias: float


def _tokens(data: np.ndarray, offsets: np.ndarray):
    kind = _CLASS[data]
    start = np.empty(len(data), bool)
    start[:1] = True
    start[1:] = kind[1:] != kind[:-1]
    first = offsets[:-1][offsets[:-1] < offsets[1:]]
    start[first] = True
    at = np.flatnonzero(start)
    end = np.append(at[1:], len(data))
    held = kind[at] > 0
    return at[held], end[held], kind[at][held]


def features(data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(feature numbers, first feature of each row and after the last)."""
    n = len(offsets) - 1
    if not len(data):
        return np.zeros(0, np.int64), np.zeros(n + 1, np.int64)
    at, end, kind = _tokens(data, offsets)
    h = span_hash(prefix_sums(LOWER[data]), at, end)

    def within(member):
        sums = np.zeros(len(data) + 1, np.int32)
        np.cumsum(member[data], out=sums[1:])
        return sums[end] - sums[at]

    upper, lower, digit = within(_UPPER), within(_LOWERCASE), within(_DIGIT)
    form = np.where(digit > 0, 5, np.where((upper >= 2) & (lower == 0), 4, np.where(upper == 1, 3, np.where(upper > 1, 2, 1)))).astype(U)
    shape = np.where(kind == 2, h, form)
    begins = np.searchsorted(at, offsets)
    row_start = np.zeros(len(at) + 1, bool)
    row_start[begins] = True
    again = np.zeros(len(at), bool)
    again[1:] = (h[1:] == h[:-1]) & ~row_start[1:-1]
    shape = np.where(again, U(7), shape)

    def before(x, by):
        out = np.zeros(len(x), U)
        out[by:] = x[:-by] if by < len(x) else x[:0]
        for j in range(by):  # tokens near a row's start have nothing before them
            spots = begins[:-1] + j
            out[spots[spots < begins[1:]]] = 11
        return out

    one, two = mix(h), mix(h + before(h, 1) * U(0xD6E8FEB86659FD93))
    s1, s2 = before(shape, 1), before(shape, 2)
    pair = mix(shape * U(0xA0761D6478BD642F) + s1 * U(0xE7037ED1A0B428DB) + U(3))
    triple = mix(shape * U(0x8EBC6AF09C88C6E3) + s1 * U(0x589965CC75374CC3) + s2 * U(0x1D8E4E27C47D124F) + U(5))
    every = np.stack([one, two, pair, triple], 1).reshape(-1)
    return (every >> U(64 - BITS)).astype(np.int64), 4 * begins


def train_rows(rows: list[tuple[np.ndarray, np.ndarray, int]], epochs: int = EPOCHS, alpha: float = 0.5, beta: float = 1.0, l1: float = 1e-3, l2: float = 1e-2) -> Model:
    """FTRL-proximal over rows of (feature numbers, values, label); the last coordinate is the bias."""
    size = (1 << BITS) + 1
    z, n = np.zeros(size), np.zeros(size)

    def weights(i):
        zi = z[i]
        return np.where(np.abs(zi) <= l1, 0.0, (np.sign(zi) * l1 - zi) / ((beta + np.sqrt(n[i])) / alpha + l2))

    for _ in range(epochs):
        for i, x, label in rows:
            w = weights(i)
            g = (1 / (1 + np.exp(-np.clip(w @ x, -35, 35))) - label) * x
            z[i] += g - (np.sqrt(n[i] + g * g) - np.sqrt(n[i])) / alpha * w
            n[i] += g * g
    w = weights(np.arange(size))
    return Model(w[:-1].astype(np.float32), float(w[-1]))


def _train(batches):
    rows, order = [], []
    for batch in batches:
        ids, labels = batch.column(0).to_pylist(), batch.column(1).to_pylist()
        for at, data, offsets in slices(batch.column(2)):
            found, begins = features(data, offsets)
            for j in range(len(offsets) - 1):
                f = found[begins[j] : begins[j + 1]]
                i, c = np.unique(f, return_counts=True)
                rows.append((np.append(i, 1 << BITS), np.append(c * (SCALE / max(len(f), 1)), 1.0), labels[at + j]))
                order.append(ids[at + j])
    by = np.argsort(mix(np.array(order, np.int64).view(U)), kind="stable") if rows else []
    model = train_rows([rows[i] for i in by])
    yield pa.RecordBatch.from_arrays([pa.array([model.weights.tobytes()], pa.binary()), pa.array([model.bias])], names=["weights", "bias"])


def train(documents: DataFrame, labels: DataFrame, column: str = "quality", folds: int = FOLDS, held: int = HELD, sample: int = SAMPLE) -> Model:
    texts = training_texts(documents, labels, column, folds, held, sample)
    row = texts.repartition(1).mapInArrow(_train, "weights binary, bias double").first()
    return Model(np.frombuffer(row["weights"], np.float32), row["bias"]) if row else Model(np.zeros(1 << BITS, np.float32), 0.0)


def score_texts(model: Model, column: pa.Array) -> np.ndarray:
    out = np.zeros(len(column))
    for at, data, offsets in slices(column, 1 << 20):
        found, begins = features(data, offsets)
        sums = np.zeros(len(found) + 1)
        np.cumsum(model.weights[found], out=sums[1:])
        count = np.diff(begins)
        out[at : at + len(count)] = (sums[begins[1:]] - sums[begins[:-1]]) * SCALE / np.maximum(count, 1)
    return 1 / (1 + np.exp(-np.clip(out + model.bias, -35, 35)))


def score(documents: DataFrame, model: Model, folds: int = FOLDS, held: int = HELD, cut: float = CUT) -> DataFrame:
    """(doc_id, held_out, score, predicted) of every row."""
    sent = documents.sparkSession.sparkContext.broadcast(model)

    def run(batches):
        for batch in batches:
            got = score_texts(sent.value, batch.column(2))
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(got), pa.array((got >= cut).astype(np.int32))], names=["doc_id", "held_out", "score", "predicted"])

    slim = documents.select(F.col("doc_id").cast("long").alias("doc_id"), (fold(F.col("doc_id"), folds) == held).alias("held_out"), F.col("text").cast("string").alias("text"))
    return slim.mapInArrow(run, "doc_id long, held_out boolean, score double, predicted int")


def keep(documents: DataFrame, model: Model, cut: float = CUT) -> DataFrame:
    """The rows, with all their columns, whose score reaches the cut."""
    sent, at = documents.sparkSession.sparkContext.broadcast(model), documents.columns.index("text")

    def run(batches):
        for batch in batches:
            yield batch.filter(pa.array(score_texts(sent.value, batch.column(at)) >= cut))

    return documents.mapInArrow(run, documents.schema)
