"""Quality classifier: a two-label linear-chain conditional random field over the lines of a document.

A line's label depends on its own features, those of the lines before and after it, and the labels next to
it. Forward-backward gives each line's probability of being good; their mean, weighed by line length, is
calibrated into the document's score. Labels exist for documents only, so training starts from lines that
carry their document's label and then lets lines of bad documents that look good change sides.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from grammargraph.llm.common import cut, slices
from grammargraph.llm.line_features import BINS, EDGES, bounded_line_bins

#: Labelled documents that training reads at most, chosen by a hash of their id, and the lines that they may have in all.
TRAIN_DOCS = 8000
TRAIN_LINES = 500_000
ACCEPT = 0.3
_SIDES = 3  # the line itself, the one before, the one after
_PAD = BINS  # stands for a neighbour beyond the text's ends
_WIDE = BINS + 1


@dataclass
class Model:
    """emit: weight of each feature for the good label; step: 2 x 2 transition scores (from, to); then the calibration."""

    emit: np.ndarray
    step: np.ndarray
    slope: float = 1.0
    shift: float = 0.0


def with_neighbours(bins: np.ndarray, per_text: np.ndarray) -> np.ndarray:
    """Feature ids of every line and its two neighbours; ids of the three places do not overlap."""
    n, k = bins.shape
    first = np.zeros(n, bool)
    starts = np.cumsum(per_text) - per_text
    first[starts[per_text > 0]] = True
    last = np.zeros(n, bool)
    last[(np.cumsum(per_text) - 1)[per_text > 0]] = True
    before, after = np.roll(bins, 1, axis=0).astype(np.int32), np.roll(bins, -1, axis=0).astype(np.int32)
    before[first], after[last] = _PAD, _PAD
    return np.concatenate((bins.astype(np.int32), before + _WIDE, after + 2 * _WIDE), axis=1)


def line_scores(emit: np.ndarray, bins: np.ndarray, per_text: np.ndarray) -> np.ndarray:
    """The weights of every line's features and its neighbours' added up; some thousand lines at a time."""
    n, k = bins.shape
    sums = np.zeros((3, n + 2))
    for side in range(3):
        part = emit[side * _WIDE : (side + 1) * _WIDE]
        for i in range(0, n, 1 << 16):
            sums[side, 1 + i : 1 + min(n, i + (1 << 16))] = part[bins[i : i + (1 << 16)]].sum(axis=1)
    own, before, after = sums[0, 1:-1], sums[1, :-2].copy(), sums[2, 2:].copy()
    some = per_text > 0
    before[(np.cumsum(per_text) - per_text)[some]] = k * emit[_WIDE + _PAD]
    after[(np.cumsum(per_text) - 1)[some]] = k * emit[2 * _WIDE + _PAD]
    return own + before + after


def _by_place(per_text: np.ndarray) -> tuple[np.ndarray, np.ndarray, list[int]]:
    """Texts ordered by falling number of lines, their first lines, and how many texts have an i-th line."""
    order = np.argsort(-per_text, kind="stable")
    start = (np.cumsum(per_text) - per_text)[order]
    most = int(per_text.max(initial=0))
    alive = np.searchsorted(-per_text[order], -np.arange(1, most + 1), "right")
    return order, start, alive.tolist()


def _through(x: np.ndarray, move: np.ndarray) -> np.ndarray:
    """Rows of x times a 2 x 2 matrix in plain sums, whose bits do not depend on how many rows there are."""
    return x[:, :1] * move[0] + x[:, 1:] * move[1]


def marginals(score: np.ndarray, step: np.ndarray, per_text: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """P(good) of every line, and the expected number of each transition. All texts advance together, line by line."""
    _, start, alive = _by_place(per_text)
    n = len(score)
    emit = np.stack((np.zeros(n), np.clip(score, -40, 40)), axis=1)
    emit = np.exp(emit - emit.max(axis=1, keepdims=True))
    move = np.exp(step - step.max())
    fwd, bwd = np.empty((n, 2)), np.ones((n, 2))
    for i, m in enumerate(alive):
        at = start[:m] + i
        here = emit[at] if i == 0 else _through(fwd[at - 1], move) * emit[at]
        fwd[at] = here / here.sum(axis=1, keepdims=True)
    for i in range(len(alive) - 2, -1, -1):
        at = start[: alive[i + 1]] + i
        back = _through(emit[at + 1] * bwd[at + 1], move.T)
        bwd[at] = back / back.sum(axis=1, keepdims=True)
    both = fwd * bwd
    good = both[:, 1] / both.sum(axis=1)
    pairs = np.zeros((2, 2))
    follows = np.ones(n, bool)
    follows[(np.cumsum(per_text) - per_text)[per_text > 0]] = False
    at = np.flatnonzero(follows)
    if len(at):
        joint = fwd[at - 1][:, :, None] * move[None] * (emit[at] * bwd[at])[:, None, :]
        pairs = (joint / joint.sum(axis=(1, 2), keepdims=True)).sum(axis=0)
    return good, pairs


def _weighed(good: np.ndarray, length: np.ndarray, per_text: np.ndarray) -> np.ndarray:
    text = np.repeat(np.arange(len(per_text)), per_text)
    weight = length + 1.0
    return np.bincount(text, weights=good * weight, minlength=len(per_text)) / np.bincount(text, weights=weight, minlength=len(per_text))


def _logit(p: np.ndarray) -> np.ndarray:
    p = np.clip(p, 1e-4, 1 - 1e-4)
    return np.log(p / (1 - p))


def _train_chain(ids: np.ndarray, labels: np.ndarray, per_text: np.ndarray, model: Model, rounds: int, l2: float) -> None:
    """Adaptive gradient steps on the conditional likelihood of the line labels, with a quadratic penalty."""
    size = _SIDES * _WIDE
    n = len(labels)
    seen = np.bincount(ids.ravel(), weights=np.repeat(labels, ids.shape[1]), minlength=size)
    follows = np.ones(n, bool)
    follows[(np.cumsum(per_text) - per_text)[per_text > 0]] = False
    at = np.flatnonzero(follows)
    seen_pairs = np.bincount((2 * labels[at - 1] + labels[at]).astype(int), minlength=4).reshape(2, 2)
    sums = [np.full(size, 1e-8), np.full((2, 2), 1e-8)]
    for _ in range(rounds):
        good, pairs = marginals(model.emit[ids].sum(axis=1), model.step, per_text)
        expected = np.bincount(ids.ravel(), weights=np.repeat(good, ids.shape[1]), minlength=size)
        for weights, gradient, total in zip((model.emit, model.step), ((seen - expected) / n - l2 * model.emit, (seen_pairs - pairs) / n - l2 * model.step), sums):
            total += gradient**2
            weights += 0.3 * gradient / np.sqrt(total)


def _calibrate(model: Model, x: np.ndarray, y: np.ndarray) -> None:
    """Newton steps of a logistic regression of the label on the logit of the document's mean."""
    a = np.stack((x, np.ones_like(x)), axis=1)
    w = np.array([1.0, 0.0])
    for _ in range(50):
        p = 1 / (1 + np.exp(-np.clip(a @ w, -40, 40)))
        h = (a * (p * (1 - p) + 1e-6)[:, None]).T @ a + 1e-3 * np.eye(2)
        w = w + np.linalg.solve(h, a.T @ (y - p) - 1e-3 * w)
    model.slope, model.shift = float(w[0]), float(w[1])


def train(bins: np.ndarray, length: np.ndarray, per_text: np.ndarray, labels: np.ndarray, rounds: int = 120, l2: float = 1e-4) -> Model:
    """A model from texts' line bins and their labels; without two kinds of labels every score is a half or the label's."""
    model = Model(np.zeros(_SIDES * _WIDE), np.zeros((2, 2)))
    if len(labels) == 0 or labels.min() == labels.max():
        model.slope, model.shift = 0.0, 0.0 if len(labels) == 0 else (4.0 if labels[0] else -4.0)
        return model
    ids = with_neighbours(bins, per_text)
    of_text = np.repeat(labels, per_text)
    lines = of_text.astype(np.int64)
    for turn in range(3):
        _train_chain(ids, lines, per_text, model, rounds if turn == 0 else rounds // 2, l2)
        good, _ = marginals(model.emit[ids].sum(axis=1), model.step, per_text)
        if turn < 2:
            # a bad document keeps its worst line bad, whatever the model thinks of it
            text = np.repeat(np.arange(len(per_text)), per_text)
            worst = np.full(len(per_text), np.inf)
            np.minimum.at(worst, text, good)
            lines = np.where((of_text == 0) & (good > 0.9) & (good > worst[text]), 1, of_text).astype(np.int64)
    _calibrate(model, _logit(_weighed(good, length, per_text)), labels.astype(float))
    return model


def scores(model: Model, texts: list[bytes]) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """(score of every text, P(good) of every line, bytes of every line, lines of every text)."""
    bins, length, per_text = bounded_line_bins(texts)
    good, _ = marginals(line_scores(model.emit, bins, per_text), model.step, per_text)
    score = 1 / (1 + np.exp(-np.clip(model.slope * _logit(_weighed(good, length, per_text)) + model.shift, -40, 40)))
    return score, good, length, per_text


#: Bytes of text that are scored in one go.
_CHUNK = 1 << 20


def _chunks(texts: list[bytes]):
    start = size = 0
    for i, t in enumerate(texts):
        size += len(t)
        if size >= _CHUNK:
            yield start, i + 1
            start, size = i + 1, 0
    if start < len(texts):
        yield start, len(texts)


def _featured(batches):
    """(id, label, bins, lengths) of (id, text, label)."""
    for batch in slices(batches, 1):
        texts = [x or b"" for x in batch.column(1).to_pylist()]
        for i, j in _chunks(texts):
            bins, length, per_text = bounded_line_bins(texts[i:j])
            ends = np.cumsum(per_text)
            yield pa.RecordBatch.from_pydict({
                "_id": batch.column(0).slice(i, j - i),
                "label": batch.column(2).slice(i, j - i),
                "bins": [bins[e - n : e].tobytes() for n, e in zip(per_text, ends)],
                "lengths": [length[e - n : e].astype(np.int64).tobytes() for n, e in zip(per_text, ends)],
            })


def fit(docs: DataFrame, labels: DataFrame, id_col: str = "doc_id", text_col: str = "text", label_col: str = "quality", limit: int = TRAIN_DOCS, lines: int = TRAIN_LINES) -> Model:
    """Train on at most limit labelled documents whose crc32(id) mod 5 is not 0; null labels and ids are left out.

    The limits bound what the driver holds: features of so many documents and lines, not the texts.
    """
    usable = labels.select(F.col(id_col).alias("_id"), F.col(label_col).cast("int").alias("_label")).where(f"_label in (0, 1) and pmod(crc32(cast(_id as string)), 5) <> 0")
    chosen = usable.groupBy("_id").agg(F.min("_label").alias("_label")).orderBy(F.xxhash64("_id"), "_id").limit(limit)
    joined = docs.select(F.col(id_col).alias("_id"), F.col(text_col).cast("binary").alias("_bytes")).join(F.broadcast(chosen), "_id")
    kind = joined.schema["_id"].dataType.simpleString()
    featured = joined.select("_id", "_bytes", "_label").mapInArrow(_featured, f"_id {kind}, label int, bins binary, lengths binary")
    # rows that repeat an id count once; of the rest, in the order of their hashes, as many as the lines allow
    single = cut(featured.groupBy("_id").agg(F.min(F.struct("label", "bins", "lengths")).alias("x")).select("_id", "x.*"))
    sizes = single.select("_id", (F.length("lengths") / 8).cast("long").alias("lines"))
    allowed = sizes.withColumn("upto", F.expr("sum(lines) over (order by xxhash64(_id), _id)")).where(F.col("upto") <= lines).select("_id")
    rows = single.join(F.broadcast(allowed), "_id").select("label", "bins", "lengths").collect()
    rows.sort(key=lambda r: (r["label"], r["bins"], r["lengths"]))
    per_text = np.array([len(r["lengths"]) // 8 for r in rows], np.int64)
    bins = np.frombuffer(b"".join(r["bins"] for r in rows), np.int16).reshape(-1, len(EDGES))
    length = np.frombuffer(b"".join(r["lengths"] for r in rows), np.int64)
    return train(bins, length, per_text, np.array([r["label"] for r in rows], np.int64))


def classify(docs: DataFrame, model: Model, id_col: str = "doc_id", text_col: str = "text", accept: float = ACCEPT) -> DataFrame:
    """(id, score, predicted, n_lines, n_good_lines) per row; null and empty texts are one empty line and get a score, too."""
    sent = docs.sparkSession.sparkContext.broadcast(model)
    chosen = docs.select(id_col, F.col(text_col).cast("binary").alias("_bytes"))
    schema = T.StructType([chosen.schema[0], *T._parse_datatype_string("score double, predicted int, n_lines long, n_good_lines long").fields])

    def run(batches):
        for batch in slices(batches, 1):
            texts = [x or b"" for x in batch.column(1).to_pylist()]
            for i, j in _chunks(texts):
                score, good, _, per_text = scores(sent.value, texts[i:j])
                text = np.repeat(np.arange(j - i), per_text)
                yield pa.RecordBatch.from_arrays([batch.column(0).slice(i, j - i), pa.array(score), pa.array((score >= accept).astype(np.int32)), pa.array(per_text.astype(np.int64)), pa.array(np.bincount(text, weights=good > 0.5, minlength=j - i).astype(np.int64))], names=[id_col, "score", "predicted", "n_lines", "n_good_lines"])

    return chosen.mapInArrow(run, schema)


def keep_good(docs: DataFrame, model: Model, text_col: str = "text", accept: float = ACCEPT) -> DataFrame:
    """The rows of docs, with all their columns, whose text scores accept or more. Nothing is shuffled."""
    sent, at = docs.sparkSession.sparkContext.broadcast(model), docs.columns.index(text_col)

    def run(batches):
        for batch in slices(batches, at):
            texts = [(x or "").encode() for x in batch.column(at).to_pylist()]
            for i, j in _chunks(texts):
                score = scores(sent.value, texts[i:j])[0]
                yield batch.slice(i, j - i).filter(pa.array(score >= accept))

    return docs.mapInArrow(run, docs.schema)
