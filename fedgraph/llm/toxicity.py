"""Toxicity of documents by multiple-instance learning over sentences.

Labels are given for documents only. A sentence's probability is a logistic
function of its words and their stems (hashed), and a document is toxic unless all of its
sentences are clean: p = 1 - prod(1 - p_s), the noisy-or. The gradient of the
document's log-likelihood reaches each sentence in proportion to its share of
the blame, so training on documents also learns which sentences offend.

Sentences end at a line break or at ``.``, ``!`` or ``?`` before white space.

The model is fitted on a bounded sample of the labelled rows: ``sample`` of them in expectation, and of these, in the
order of a hash of the id, ``sample_bytes`` of text. One task fits it, so the driver holds the model alone,
``2**bits`` numbers whatever the corpus. Scores use the text alone.

Defined cases: a null or empty text, or one without words, has no sentences and
gets the model's floor, the probability that the noisy-or leaves to a document without
an offending sentence; with no labelled row all scores are that floor, with labels of one kind the share of
toxic ones (within the floor's bounds); label rows that repeat an id count each; a null label is no label; further
columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .shared import ship
from .words import Words, hash_spans, mix, parts, split_words, text_bytes, up_to

_ENDS = np.zeros(256, bool)
_ENDS[[ord(c) for c in ".!?"]] = True
_STRIP = np.zeros(256, bool)
_STRIP[[ord(c) for c in ".,;:!?\"'()[]"]] = True
_LOWER = np.arange(256, dtype=np.uint8)
_LOWER[65:91] += 32
SAMPLE, SAMPLE_BYTES = 20_000, 64 << 20
_STEM = 5


@dataclass
class Model:
    weights: np.ndarray
    bias: float
    floor: float
    threshold: float = 0.5
    learned: bool = True  #: else every score is the floor


def sentences(words: Words) -> tuple[np.ndarray, np.ndarray]:
    """The first word of each sentence, and the text it belongs to."""
    n = len(words.start)
    if not n:
        return np.zeros(0, np.int64), np.zeros(0, np.int64)
    begins = np.zeros(n, bool)
    begins[words.first[:-1][np.diff(words.first) > 0]] = True
    breaks = np.concatenate([[0], np.cumsum(words.data == 10)])
    begins[1:] |= _ENDS[words.data[words.end[:-1] - 1]] | (breaks[words.start[1:]] > breaks[words.start[:-1]])
    at = np.flatnonzero(begins)
    return at, np.searchsorted(words.first, at, "right") - 1


def features(texts: pa.Array, bits: int) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Two hashed features of each word, itself (in lower case, without punctuation around it) and its first
    ``_STEM`` bytes; its sentence; the text of each sentence; the number of the first word of each sentence."""
    words = split_words(texts, hashed=False)
    data = _LOWER[words.data]
    at, doc = sentences(words)
    start, end = words.start.copy(), words.end.copy()
    for _ in range(3):
        start += _STRIP[data[np.minimum(start, end - 1)]] & (start < end - 1)
        end -= _STRIP[data[end - 1]] & (start < end - 1)
    h = [hash_spans(data, start, end), mix(hash_spans(data, start, np.minimum(end, start + _STEM)))]
    sentence = np.repeat(np.arange(len(at)), np.diff(np.append(at, len(start))))
    return (np.stack(h) >> np.uint64(64 - bits)).astype(np.int64), sentence, doc, at


def _sums(values: np.ndarray, at: np.ndarray) -> np.ndarray:
    return np.add.reduceat(values, at) if len(at) else np.zeros(0)


def fit(texts: list[str] | pa.Array, labels: np.ndarray, bits: int, rounds: int = 300, rate: float = 0.2, decay: float = 3e-5, floor: float = 0.02, lift: float = 1.3) -> Model:
    """Maximum likelihood of document labels under the noisy-or, by Adam on the whole sample.

    Only features that toxic documents hold ``lift`` times as often as documents at large, and two at least, get a weight.
    """
    w, bias = np.zeros(1 << bits), -4.0
    y = labels.astype(float)
    if not len(y) or y.min() == y.max():
        return Model(w.astype(np.float32), bias, float(np.clip(y.mean() if len(y) else floor, floor, 1 - floor)), learned=False)
    texts = pa.array(texts, pa.large_string())

    def pieces() -> Iterator[tuple]:
        before = 0
        for part in parts([pa.RecordBatch.from_arrays([texts], ["text"])], "text", 1 << 20):
            yield before, *features(part.column("text"), bits)
            before += part.num_rows

    held, toxic_held = np.zeros(1 << bits), np.zeros(1 << bits)
    for before, f, sentence, doc, _ in pieces():
        for x in f:
            pairs = np.unique(doc[sentence] << bits | x)
            held += np.bincount(pairs & (1 << bits) - 1, minlength=1 << bits)
            toxic_held += np.bincount(pairs[y[before + (pairs >> bits)] > 0] & (1 << bits) - 1, minlength=1 << bits)
    # only what goes with toxic documents can tell of them; the rest isn't held, so little memory is needed
    useful = (toxic_held >= 2) & (toxic_held > lift * held * y.mean())
    kept, docs, n = [], [], 0
    for before, f, sentence, doc, at in pieces():
        for x in f:
            some = useful[x]
            kept.append((x[some].astype(np.int32), (sentence[some] + n).astype(np.int32)))
        docs.append(doc + before)
        n += len(at)
    doc = np.concatenate(docs)
    f, sentence = (np.concatenate(x) for x in zip(*kept, strict=True))
    del kept, docs
    used, f = np.unique(f, return_inverse=True)
    v = np.zeros(len(used) + 1)
    v[-1] = bias
    m1, m2 = np.zeros_like(v), np.zeros_like(v)
    for t in range(1, rounds + 1):
        s = np.clip(np.bincount(sentence, v[f], len(doc)) + v[-1], -15, 15)
        p = 1 / (1 + np.exp(-s))
        clean = np.bincount(doc, np.log1p(-p), len(y)) + np.log1p(-floor)
        toxic = np.clip(-np.expm1(clean), 1e-9, 1)
        blame = np.where(y > 0, -(1 - toxic) / toxic, 1.0)[doc] * p  # gradient of the negative log-likelihood
        g = np.append(np.bincount(f, blame[sentence], len(used)), blame.sum()) / len(y)
        g[:-1] += decay * np.sign(v[:-1])
        m1, m2 = 0.9 * m1 + 0.1 * g, 0.999 * m2 + 0.001 * g * g
        step = rate * (0.02 + 0.98 * (1 - t / rounds))
        v -= step * (m1 / (1 - 0.9**t)) / (np.sqrt(m2 / (1 - 0.999**t)) + 1e-8)
    w[used] = v[:-1]
    return Model(w.astype(np.float32), float(v[-1]), floor)


def score(texts: pa.Array, model: Model) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Noisy-or of every text; and of its sentences: probability, text, number of the first word."""
    bits = len(model.weights).bit_length() - 1
    f, _, doc, at = features(texts, bits)
    w = model.weights
    p = 1 / (1 + np.exp(-np.clip(_sums((w[f[0]] + w[f[1]]).astype(float), at) + model.bias, -15, 15))) * model.learned
    clean = np.bincount(doc, np.log1p(-p), len(texts)) + np.log1p(-model.floor)
    return np.clip(-np.expm1(clean), 0, 1), p, doc, at


def train(docs: DataFrame, labels: DataFrame, keep: Column | None = None, sample: int = SAMPLE, bits: int = 18, sample_bytes: int = SAMPLE_BYTES) -> Model:
    """Fits on a sample of labelled documents; ``keep`` may leave documents out (a held-out fold)."""
    ship(docs.sparkSession)
    marks = labels.where(F.col("toxic").isNotNull() & F.col("doc_id").isNotNull()).select(F.col("doc_id").cast("long").alias("doc_id"), F.col("toxic").cast("int").alias("toxic"))
    marks = marks.where(keep) if keep is not None else marks
    n = marks.count()
    if n > sample:
        marks = marks.where(F.pmod(F.xxhash64("doc_id", F.lit("sample")), F.lit(1 << 30)) < int(sample / n * (1 << 30)))
    texts = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text")).where(F.col("text").isNotNull())
    rows = marks.join(texts, "doc_id").select("text", "toxic", F.xxhash64("doc_id", F.lit("order")).alias("order"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held = list(up_to(batches, "text", sample_bytes))
        if held:
            rows = pa.Table.from_batches(held).combine_chunks()
            held.clear()
            texts = rows["text"].cast(pa.large_string()).combine_chunks()
            model = fit(texts, rows["toxic"].to_numpy(), bits)
            yield pa.RecordBatch.from_pydict({"weights": [model.weights.tobytes()], "bias": [model.bias], "floor": [model.floor], "learned": [model.learned]})

    got = rows.repartition(1).sortWithinPartitions("order", "toxic", "text").select("text", "toxic").mapInArrow(run, "weights binary, bias double, floor double, learned boolean").first()
    return Model(np.frombuffer(got.weights, np.float32), got.bias, got.floor, learned=got.learned) if got else fit([], np.zeros(0), bits)


def _ready(docs: DataFrame, model: Model) -> tuple[DataFrame, object]:
    spark = ship(docs.sparkSession)
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    return rows, spark.sparkContext.broadcast(model)


def toxicity(docs: DataFrame, model: Model) -> DataFrame:
    """doc_id, score (0 to 1) and predicted (0 or 1) of every row."""
    rows, shared = _ready(docs, model)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in parts(batches, "text"):
            p = score(batch.column("text"), shared.value)[0]
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array(p), pa.array((p >= shared.value.threshold).astype(np.int32))], ["doc_id", "score", "predicted"])

    return rows.mapInArrow(run, "doc_id long, score double, predicted int")


def without_toxic(docs: DataFrame, model: Model) -> DataFrame:
    """The rows of ``docs`` that the model doesn't call toxic, with all their columns."""
    shared = ship(docs.sparkSession).sparkContext.broadcast(model)
    at, names = docs.columns.index("text"), docs.columns

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in parts([batch.rename_columns([f"c{i}" for i in range(len(names))])], f"c{at}"):
                keep = score(part.column(at), shared.value)[0] < shared.value.threshold
                yield part.rename_columns(names).filter(pa.array(keep))

    return docs.mapInArrow(run, docs.schema)


def offending_sentences(docs: DataFrame, model: Model, least: float = 0.5) -> DataFrame:
    """doc_id, sentence, start and end (bytes in UTF-8), text and score of every sentence that offends."""
    rows, shared = _ready(docs, model)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in parts(batches, "text"):
            texts = batch.column("text")
            _, p, doc, at = score(texts, shared.value)
            words = split_words(texts, hashed=False)
            ids = batch.column("doc_id").to_pylist()
            origin = text_bytes(texts)[1]
            first = np.searchsorted(doc, np.arange(batch.num_rows))
            last = np.append(at[1:], len(words.start)) - 1
            out = [(ids[doc[i]], int(i - first[doc[i]]), int(words.start[at[i]] - origin[doc[i]]), int(words.end[last[i]] - origin[doc[i]]), words.data[words.start[at[i]] : words.end[last[i]]].tobytes().decode("utf-8", "replace"), float(p[i])) for i in np.flatnonzero(p >= least)]
            if out:
                kinds = (pa.int64(), pa.int32(), pa.int64(), pa.int64(), pa.string(), pa.float64())
                yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*out, strict=True), kinds, strict=True)], ["doc_id", "sentence", "start", "end", "text", "score"])

    return rows.mapInArrow(run, "doc_id long, sentence int, start long, end long, text string, score double")
