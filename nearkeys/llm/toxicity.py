"""Toxicity by multiple-instance learning.

A document is a bag of sentences.  A sentence's score is a logistic function of its words and their
first few bytes (hashed, so that inflected forms share a stem); the document's is their noisy-or.
Training sees document labels only: the gradient of the noisy-or decides which sentences carry a
positive label, and the sentence scores then locate what offends.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from nearkeys.llm import words as W

FEATURES = 1 << 22
PREFIXES = (5, 6, 7)
#: Labelled documents the classifier is fitted on, at most.
SAMPLE_DOCUMENTS = 12_000
FOLDS = 5
#: A telling feature stands in so many toxic documents at least, and so many times as often there as in others.
TELLING_DOCUMENTS, TELLING_LIFT = 4, 8.0
#: Toxic documents weigh as much as the others together, but no more than so many times their number.
MOST_WEIGHT = 4.0
_solid = np.zeros(256, bool)
_solid[[*range(48, 58), *range(65, 91), *range(97, 123), *range(128, 256)]] = True
_ends = np.zeros(256, bool)
_ends[[0x0A, 0x21, 0x2E, 0x3F]] = True


@dataclass
class Model:
    """Weights of hashed features (the last slot stands for "none" and stays 0), and every sentence's bias."""

    weights: np.ndarray
    bias: float


def bag(data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Features of each word (one row), first word of each sentence, the sentence's document and byte span."""
    w = W.words(data, offsets, fold_case=True, solid=_solid, prefixes=PREFIXES)
    base = offsets - offsets[0]
    cuts = np.cumsum(_ends[w.data]) if len(w.data) else np.zeros(0, np.int64)
    part = cuts[w.start] if len(w.start) else np.zeros(0, np.int64)
    doc = np.repeat(np.arange(len(w.counts)), w.counts)
    new = np.ones(len(part), bool)
    new[1:] = (part[1:] != part[:-1]) | (doc[1:] != doc[:-1])
    first = np.flatnonzero(new)
    last = np.concatenate((first[1:], [len(part)])) - 1 if len(first) else first
    owner = doc[first]
    span = np.stack((w.start[first] - base[owner], w.end[last] - base[owner]), axis=1) if len(first) else np.zeros((0, 2), np.int64)
    heads = np.where(w.prefixes == 0, FEATURES, (w.prefixes & W.U(FEATURES - 1)).astype(np.int64))
    feature = np.concatenate(((w.hashes & W.U(FEATURES - 1)).astype(np.int64)[None], heads)).T
    return feature, first, owner, span


def sentence_scores(model: Model, feature: np.ndarray, first: np.ndarray) -> np.ndarray:
    """Probability of each sentence; one without any weighted word has none, so that length alone never adds up."""
    if not len(first):
        return np.zeros(0)
    weight = model.weights[feature]
    z = np.add.reduceat(weight.sum(axis=1, dtype=np.float64), first) + model.bias
    some = np.logical_or.reduceat((weight != 0).any(axis=1), first)
    return np.where(some, 1 / (1 + np.exp(-np.clip(z, -30, 30))), 0.0)


def noisy_or(p: np.ndarray, owner: np.ndarray, docs: int) -> np.ndarray:
    """1 - product of (1 - p) over each document's sentences; a document without any scores 0."""
    return -np.expm1(np.bincount(owner, np.log1p(-np.minimum(p, 1 - 1e-12)), minlength=docs))


Bag = tuple[np.ndarray, np.ndarray, int]


def condense(feature: np.ndarray, first: np.ndarray, keep: np.ndarray) -> Bag:
    """What training needs of a document: the words with a telling feature (other features are "none"), the sentence
    of each, and the number of sentences with such words; the others score 0 whatever the weights."""
    feature = np.where(keep[feature], feature, FEATURES)
    hit = np.flatnonzero((feature != FEATURES).any(axis=1))
    which, sentence = np.unique(np.searchsorted(first, hit, "right"), return_inverse=True)
    return feature[hit], sentence, len(which)


def train(bags: list[Bag], labels: np.ndarray, *, epochs: int = 30, rate: float = 0.5, l1: float = 1e-4, bias: float = -5.0, seed: int = 3) -> Model:
    """Fit by mini-batches with per-weight step sizes and a soft threshold that zeroes idle weights.

    Without both labels the model says almost 0 for everything.
    """
    w = np.zeros(FEATURES + 1)
    if len(set(labels.tolist())) < 2:
        return Model(w.astype(np.float32), bias - 10)
    positive = min(MOST_WEIGHT, max(1.0, (labels != 1).sum() / (labels == 1).sum()))
    small = bags
    rng, square, square_b = np.random.default_rng(seed), np.full(FEATURES + 1, 1e-8), 1e-8
    for _ in range(epochs):
        order = rng.permutation(len(small))
        for start in range(0, len(order), 64):
            some = [small[i] for i in order[start : start + 64]]
            y = labels[order[start : start + 64]]
            sizes = np.array([s[2] for s in some])
            shift = np.cumsum(sizes) - sizes
            feature = np.concatenate([s[0] for s in some])
            sentence = np.concatenate([s[1] + k for s, k in zip(some, shift)])
            owner = np.repeat(np.arange(len(some)), sizes)
            z = np.bincount(sentence, w[feature].sum(axis=1), minlength=int(sizes.sum())) + bias
            slope = _slope(z, owner, y, positive) / len(some)
            used, at = np.unique(feature, return_inverse=True)
            g = np.bincount(at.ravel(), np.repeat(slope[sentence], feature.shape[1]), minlength=len(used))
            square[used] += g * g
            step = rate / np.sqrt(square[used])
            moved = w[used] - step * g
            w[used] = np.sign(moved) * np.maximum(np.abs(moved) - step * l1, 0)
            w[FEATURES] = 0
            gb = slope.sum()
            square_b += gb * gb
            bias -= rate / np.sqrt(square_b) * gb
    return Model(w.astype(np.float32), float(bias))


def _slope(z: np.ndarray, owner: np.ndarray, y: np.ndarray, positive: float) -> np.ndarray:
    """Derivative of the documents' log loss by each sentence's logit ``z``; toxic documents count ``positive`` times."""
    p = 1 / (1 + np.exp(-np.clip(z, -30, 30)))
    total = np.clip(noisy_or(p, owner, len(y)), 1e-6, 1)
    return p * np.where(y == 1, -positive * (1 - total) / total, 1.0)[owner]


def _buffers(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    return W.text_buffers(column)


def held_out(doc_id) -> F.col:
    """Whether a row belongs to the fold that never trains."""
    return F.crc32(doc_id.cast("string").cast("binary")) % FOLDS == 0


def _telling(rows: DataFrame) -> np.ndarray:
    """Which features are telling, by counts of documents that Spark sums up; at most ``FEATURES`` numbers return."""
    size = {r["y"]: r["count"] for r in rows.groupBy((F.col("y") == 1).cast("int").alias("y")).count().collect()}

    def run(batches):
        for batch in batches:
            data, offsets = _buffers(batch.column("text"))
            parts: list[list[np.ndarray]] = [[], []]
            for i, y in enumerate(batch.column("y").to_pylist()):
                parts[int(y == 1)].append(np.unique(bag(data, offsets[i : i + 2])[0]))
            for toxic, part in enumerate(parts):
                feature, n = np.unique(np.concatenate(part), return_counts=True) if part else (np.zeros(0, np.int64),) * 2
                yield pa.RecordBatch.from_arrays([pa.array(feature, pa.int64()), pa.array(n * toxic, pa.int64()), pa.array(n * (1 - toxic), pa.int64())], ["feature", "n1", "n0"])

    counts = rows.mapInArrow(run, "feature long, n1 long, n0 long").groupBy("feature").agg(F.sum("n1").alias("n1"), F.sum("n0").alias("n0"))
    often = f"n1 >= {TELLING_DOCUMENTS} and n1 / {max(1, size.get(1, 0))} >= {TELLING_LIFT} * (n0 + 1) / {max(1, size.get(0, 0))}"
    found = counts.filter(often).filter(F.col("feature") < FEATURES).select("feature").toArrow().column("feature").to_numpy()
    keep = np.zeros(FEATURES + 1, bool)
    keep[found] = True
    return keep


def fit(docs: DataFrame, labels: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", label_col: str = "toxic", sample: int = SAMPLE_DOCUMENTS) -> Model:
    """Model from the labelled documents outside the held-out fold, ``sample`` of them at most (by hash).

    Whole texts are read; the driver gets only words with a telling feature.  Rows with null ids or labels do
    not train; of repeated labels the greatest counts; rows that share an id all train.  Without labels of
    both kinds, or without documents, the model rejects nothing.
    """
    known = labels.select(F.col(id_col).alias("id"), F.col(label_col).cast("int").alias("y")).filter("id is not null and y is not null")
    known = known.filter(~held_out(F.col("id"))).groupBy("id").agg(F.max("y").alias("y")).orderBy(F.xxhash64("id"), "id").limit(sample)
    rows = docs.select(F.col(id_col).alias("id"), F.col(text_col).alias("text")).join(F.broadcast(known), "id").select("id", "y", "text")
    share = docs.sparkSession.sparkContext.broadcast(np.packbits(_telling(rows)))

    def run(batches):
        keep = np.unpackbits(share.value)[: FEATURES + 1].astype(bool)
        for batch in batches:
            data, offsets = _buffers(batch.column("text"))
            bags = [condense(*bag(data, offsets[i : i + 2])[:2], keep) for i in range(batch.num_rows)]
            lists = [pa.array([b[k].ravel().astype(np.int32) for b in bags], pa.list_(pa.int32())) for k in (0, 1)]
            yield pa.RecordBatch.from_arrays([batch.column("id"), batch.column("y"), *lists, pa.array([b[2] for b in bags], pa.int32())], ["id", "y", "feature", "sentence", "sentences"])

    kind = rows.schema["id"].dataType.simpleString()
    got = rows.mapInArrow(run, f"id {kind}, y int, feature array<int>, sentence array<int>, sentences int").toArrow().sort_by([("id", "ascending"), ("sentences", "ascending")])
    bags = [(f.values.to_numpy().reshape(-1, len(PREFIXES) + 1), s.values.to_numpy().astype(np.int64), n) for f, s, n in zip(got.column("feature"), got.column("sentence"), got.column("sentences").to_pylist())]
    return train(bags, got.column("y").to_numpy())


def score(docs: DataFrame, model: Model, *, text_col: str = "text", carry: list[str]) -> DataFrame:
    """The columns ``carry`` and ``toxicity`` (0 to 1) per row; map-only.

    A null or empty text, or one without words, has no sentences and scores 0.  Long texts are scored whole;
    repeated rows score alike; ids are not used; columns outside ``carry`` are not read, whatever their
    names; an empty table gives an empty result.
    """
    share = docs.sparkSession.sparkContext.broadcast((model.weights, model.bias))
    names = [f"c{i}" for i in range(len(carry))]
    rows = docs.select(*(F.col(c).alias(n) for c, n in zip(carry, names)), F.col(text_col).alias("text"))
    fields = ", ".join(f"{f.name} {f.dataType.simpleString()}" for f in rows.select(*names).schema)

    def run(batches):
        model = Model(*share.value)
        for batch in batches:
            data, offsets = _buffers(batch.column("text"))
            out, row = np.zeros(batch.num_rows), 0
            while row < batch.num_rows:
                stop = max(row + 1, int(np.searchsorted(offsets, offsets[row] + (4 << 20), "right")) - 1)
                feature, first, owner, _ = bag(data, offsets[row : stop + 1])
                out[row:stop] = noisy_or(sentence_scores(model, feature, first), owner, stop - row)
                row = stop
            yield pa.RecordBatch.from_arrays([*(batch.column(n) for n in names), pa.array(np.clip(out, 0, 1))], [*names, "toxicity"])

    out = rows.mapInArrow(run, f"{fields}, toxicity double")
    return out.select(*(F.col(n).alias(c) for c, n in zip(carry, names)), "toxicity")


def locate(docs: DataFrame, model: Model, *, id_col: str = "doc_id", text_col: str = "text", least: float = 0.5) -> DataFrame:
    """Sentences with a score of ``least`` or more: ``(doc_id, start, end, sentence, score)``, places in UTF-8 bytes.

    Null and empty texts have no sentences; null ids stay null, repeated rows give their sentences again; an
    empty table gives no rows; other columns are not read.
    """
    share = docs.sparkSession.sparkContext.broadcast((model.weights, model.bias))
    rows = docs.select(F.col(id_col).alias("id"), F.col(text_col).alias("text"))

    def run(batches):
        model = Model(*share.value)
        for batch in batches:
            data, offsets = _buffers(batch.column("text"))
            cols = [[] for _ in range(5)]
            for i, id_ in enumerate(batch.column("id").to_pylist()):
                feature, first, _, span = bag(data, offsets[i : i + 2])
                p = sentence_scores(model, feature, first)
                for k in np.flatnonzero(p >= least):
                    a, b = span[k].tolist()
                    for c, v in zip(cols, (id_, a, b, data[offsets[i] + a : offsets[i] + b].tobytes().decode(), float(p[k]))):
                        c.append(v)
            types = [batch.schema.field("id").type, pa.int64(), pa.int64(), pa.string(), pa.float64()]
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(cols, types)], ["doc_id", "start", "end", "sentence", "score"])

    return rows.mapInArrow(run, f"doc_id {rows.schema['id'].dataType.simpleString()}, start long, end long, sentence string, score double")


def score_documents(docs: DataFrame, labels: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", label_col: str = "toxic") -> DataFrame:
    """``(doc_id, held_out, score, predicted)`` per row, by a model fitted outside the held-out fold.

    Null, empty and wordless texts score 0; long texts are scored whole; a null id has a null ``held_out``;
    rows that share an id are scored by their own texts, ties at 0.5 are predicted 1; an empty table gives
    an empty result; other columns are not read.
    """
    model = fit(docs, labels, id_col=id_col, text_col=text_col, label_col=label_col)
    out = score(docs, model, text_col=text_col, carry=[id_col])
    return out.select(F.col(id_col).alias("doc_id"), held_out(F.col(id_col)).alias("held_out"), F.col("toxicity").alias("score"), (F.col("toxicity") >= 0.5).cast("int").alias("predicted"))
