"""Language of documents and of the spans in them.

Scripts come first: the ranges of a word's letters leave only languages that
were learned with that script as candidates. Among them each word gets a log
score per language from hashed letter n-grams (one to four bytes of UTF-8, with the
word's ends marked) under smoothed counts, and Viterbi with a switching penalty labels the
words, so a short run of odd words doesn't change the language but a passage
does. A document's language is the one with the most letters.

The model is fitted on a bounded sample of labelled texts: ``sample`` of them in expectation, chosen by a hash of the
id, and of these, in the order of another hash, ``sample_bytes`` of text. One task fits it; the driver holds the model
alone, ``2**bits`` numbers a language.

Words are runs of letters by their Unicode category and of the marks on them; all else separates them and is no
evidence. A word's script is that of its first letter, by the letter's Unicode name. Texts are cut into stretches of
``_STRETCH`` words; those of longer texts are worked out side by side for every language at the start, chained, and
gone through again with the start known: the result is that of one pass over the text, however long.

Defined cases: ``und`` with score 0 for a null text and one without a letter, and
for all if nothing was learned; null languages aren't learned; a word in a
script that no learned language has gives no preference; ties go to the
language first in order; further columns are ignored.
"""

from __future__ import annotations

import unicodedata
from collections.abc import Iterator
from dataclasses import dataclass
from functools import cache

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .shared import ship
from .words import mix, parts, text_bytes, up_to

SAMPLE, SAMPLE_BYTES = 6_000, 32 << 20
_STRETCH, _PIECE, _CELLS = 256, 1 << 19, 1 << 24
_MARK, _REST, _SCRIPTS = 1, 2, 256


@cache
def _kinds() -> np.ndarray:
    """For each code point 0 for no letter, 1 for a mark, 2 and up for a letter: its script by the first word of its name.

    Scripts are numbered by their first letter; those beyond the table's width, and letters named for no script, share 2.
    """
    out, scripts = np.zeros(0x110000, np.uint8), {}
    for cp in range(0x110000):
        c = chr(cp)
        if c.isalpha():  # the categories of letters
            name = unicodedata.name(c, "REST").split(" ")[0]
            out[cp] = scripts.setdefault(name, min(len(scripts) + _REST + 1, _SCRIPTS)) % _SCRIPTS or _REST
    marks = [cp for a, b in ((0x300, 0x3000), (0x3000, 0x20000), (0xE0100, 0xE01F0)) for cp in range(a, b) if unicodedata.category(chr(cp))[0] == "M"]
    out[marks] = _MARK
    return out


@dataclass
class Model:
    languages: list[str]
    scores: np.ndarray
    scripts: np.ndarray
    penalty: float = 8.0


def _letters(texts: pa.Array) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Bytes in lower case, start and end of each word, the number of words before each text, and the script of each word."""
    raw, offsets = text_bytes(texts)
    low = raw.copy()
    low[(raw >= 0x41) & (raw <= 0x5A)] += 32
    if len(raw) > 1:  # Latin-1 capitals
        low[1:][(raw[:-1] == 0xC3) & (raw[1:] >= 0x80) & (raw[1:] <= 0x9E) & (raw[1:] != 0x97)] += 32
    at = np.flatnonzero((raw & 0xC0) != 0x80)  # where characters begin
    lead = raw[at]
    kind = _kinds()[lead]
    many = np.flatnonzero(lead >= 0xC0)
    tail = np.append(raw, np.zeros(3, np.uint8))
    begin, first = at[many], lead[many].astype(np.int32)
    b1, b2, b3 = ((tail[begin + i] & 0x3F).astype(np.int32) for i in (1, 2, 3))
    point = np.where(first < 0xE0, (first & 0x1F) << 6 | b1, np.where(first < 0xF0, (first & 0x0F) << 12 | b1 << 6 | b2, (first & 0x07) << 18 | b1 << 12 | b2 << 6 | b3))
    kind[many] = _kinds()[np.minimum(point, 0x10FFFF)]
    inside, letters = kind > 0, np.flatnonzero(kind >= _REST)
    edge = np.zeros(len(at) + 1, bool)
    edge[np.searchsorted(at, offsets)] = True
    begins, ends = inside.copy(), inside.copy()
    if len(at):
        begins[1:] &= ~inside[:-1] | edge[1:-1]
        ends[:-1] &= ~inside[1:] | edge[1:-1]
    start, last = np.flatnonzero(begins), np.flatnonzero(ends)
    place = np.searchsorted(letters, start)  # a word begins with a letter: marks before it are none of it
    some = np.flatnonzero((place < len(letters)) & (letters[np.minimum(place, len(letters) - 1)] <= last)) if len(letters) else np.zeros(0, np.int64)
    start, last = letters[place[some]] if len(some) else some, last[some]
    stop = np.append(at, len(raw))[last + 1]
    return low, at[start], stop, np.searchsorted(at[start], offsets), kind[start]


def _grams(low: np.ndarray, start: np.ndarray, end: np.ndarray, bits: int) -> Iterator[np.ndarray]:
    """For n = 1 to 4: the hashed n-gram that ends at each byte of ``^word$``, words laid end to end."""
    size = end - start + 2
    at = np.cumsum(size) - size
    place = np.arange(size.sum()) - np.repeat(at, size)
    source = np.repeat(start - 1, size) + place
    value = low[np.clip(source, 0, len(low) - 1)].astype(np.uint64) + np.uint64(1)
    value[at] = value[at + size - 1] = 0
    key = value.copy()
    for n in range(1, 5):
        if n > 1:
            key[n - 1 :] |= value[: len(value) - n + 1] << np.uint64(9 * (n - 1))
        hashed = (mix(key + (np.uint64(n) << np.uint64(60))) >> np.uint64(64 - bits)).astype(np.int64)
        hashed[place < n - 1] = -1
        if n == 1:
            hashed[value == 0] = -1
        yield hashed


def fit(texts: list[str] | pa.Array, languages: list[str], bits: int = 18) -> Model:
    names, texts, given = sorted(set(languages)), pa.array(texts, pa.large_string()), np.array(languages, object)
    counts = np.zeros((max(len(names), 1), 1 << bits))
    scripts = np.zeros((_SCRIPTS, max(len(names), 1)), bool)
    totals = np.zeros((4, max(len(names), 1)))
    sizes = np.zeros((4, 1 << bits), bool)
    for k, name in enumerate(names):
        low, start, end, _, kind = _letters(texts.filter(pa.array(given == name)))
        for a in range(0, len(start), 1 << 16):
            for n, g in enumerate(_grams(low, start[a : a + (1 << 16)], end[a : a + (1 << 16)], bits)):
                g = g[g >= 0]
                counts[k] += np.bincount(g, minlength=1 << bits)
                totals[n, k] += len(g)
                sizes[n, np.unique(g)] = True
        share = np.bincount(kind, minlength=_SCRIPTS)
        scripts[:, k] = share > 0.01 * max(share.sum(), 1)
    scores = np.zeros_like(counts)
    for n in range(4):
        kinds = np.flatnonzero(sizes[n])
        scores[:, kinds] = np.log((counts[:, kinds] + 0.5) / (totals[n][:, None] + 0.5 * len(kinds)))
    scores -= scores.mean(axis=0)
    return Model(names, np.clip(scores, -4, 4).T.astype(np.float32).copy(), scripts)


def word_scores(texts: pa.Array, model: Model) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """A log score for each word and language; start, end and number of words before each text."""
    low, start, end, first, kind = _letters(texts)
    bits = len(model.scores).bit_length() - 1
    table = np.vstack([model.scores, np.zeros((1, model.scores.shape[1]), np.float32)])
    out = np.zeros((len(start), len(model.languages)), np.float32)
    total = np.concatenate([[0], np.cumsum(end - start)])
    a = 0
    while a < len(start):
        b = max(a + 1, int(np.searchsorted(total, total[a] + _PIECE, "right")) - 1)
        size = end[a:b] - start[a:b] + 2
        at = np.cumsum(size) - size
        value = sum(table[g] for g in _grams(low, start[a:b], end[a:b], bits))
        out[a:b] = np.add.reduceat(value, at, axis=0)
        a = b
    fits = model.scripts[kind]
    odd = ~fits.any(axis=1)
    out[odd] = 0
    fits[odd] = True
    # a word says no more than a clear one does: one odd word shouldn't outweigh its passage
    return np.where(fits, np.clip(out, -12, 12), -30).astype(np.float32), start, end, first


def _paths(scores: np.ndarray, begin: np.ndarray, length: np.ndarray, penalty: float, start: np.ndarray, end: np.ndarray, out: np.ndarray) -> None:
    """Writes the best labels of each stretch to ``out``; ``start`` and ``end`` are its first and last label, or -1 if free."""
    k, order = scores.shape[1], np.argsort(-length, kind="stable")
    step = max(1, _CELLS // (_STRETCH * k))
    for a in range(0, len(order), step):
        part = order[a : a + step]
        b, n = begin[part], length[part]
        value = scores[b].astype(np.float32)
        value[(start[part, None] >= 0) & (start[part, None] != np.arange(k))] = -np.inf
        back = np.zeros((int(n[0]), len(part), k), np.int16)
        for t in range(1, int(n[0])):
            on = int(np.searchsorted(-n, -t, "left"))
            v = value[:on]
            top = v.argmax(axis=1)[:, None]
            best = np.take_along_axis(v, top, 1) - penalty
            stay = v >= best
            back[t, :on] = np.where(stay, np.arange(k), top)
            value[:on] = np.where(stay, v, best) + scores[b[:on] + t]
        label = np.where(end[part] >= 0, end[part], value.argmax(axis=1))
        rows = np.arange(len(part))
        for t in range(int(n[0]) - 1, -1, -1):
            on = int(np.searchsorted(-n, -t, "left"))
            out[b[:on] + t] = label[:on]
            if t:
                label[:on] = back[t, rows[:on], label[:on]]


def _transfers(scores: np.ndarray, begin: np.ndarray, length: np.ndarray, penalty: float) -> np.ndarray:
    """[i, s, l]: the best value of stretch i from label s at its first word to label l at its last."""
    k, order = scores.shape[1], np.argsort(-length, kind="stable")
    out = np.empty((len(begin), k, k), np.float32)
    step = max(1, _CELLS // (k * k))
    for a in range(0, len(order), step):
        part = order[a : a + step]
        b, n = begin[part], length[part]
        value = np.full((len(part), k, k), -np.inf, np.float32)
        value[:, np.arange(k), np.arange(k)] = scores[b]
        for t in range(1, int(n[0])):
            on = int(np.searchsorted(-n, -t, "left"))
            v = value[:on]
            value[:on] = np.maximum(v, v.max(axis=2, keepdims=True) - penalty) + scores[b[:on] + t][:, None, :]
        out[part] = value
    return out


def viterbi(scores: np.ndarray, first: np.ndarray, penalty: float) -> np.ndarray:
    """The best label of each word: sum of its scores, less the penalty for each change inside a text."""
    n, k = scores.shape
    out = np.zeros(n, np.int64)
    if not n or k < 2:
        return out
    count = np.diff(first)
    pieces = -(-count // _STRETCH)
    doc = np.repeat(np.arange(len(count)), pieces)
    begin = first[doc] + (np.arange(len(doc)) - np.repeat(np.cumsum(pieces) - pieces, pieces)) * _STRETCH
    length = np.minimum(begin + _STRETCH, first[doc + 1]) - begin
    start, end = np.full(len(begin), -1), np.full(len(begin), -1)
    # the stretches of longer texts: from label to label, some at a time, then chained
    many = np.flatnonzero(np.repeat(pieces > 1, pieces))
    opens, closes = begin[many] == first[doc[many]], begin[many] + length[many] == first[doc[many] + 1]
    came, entered = np.zeros((len(many), k), np.int16), np.zeros((len(many), k), np.int16)
    last, step = np.zeros(len(many), np.int64), max(1, _CELLS // (k * k))
    move = penalty * (1 - np.eye(k, dtype=np.float32))
    for a in range(0, len(many), step):
        some = many[a : a + step]
        for j, value in enumerate(_transfers(scores, begin[some], length[some], penalty), a):
            if not opens[j]:
                enter = state[:, None] - move
                entered[j] = enter.argmax(axis=0)
                value = enter.max(axis=0)[:, None] + value
            came[j], state = value.argmax(axis=0), value.max(axis=0)
            if closes[j]:
                last[j] = state.argmax()
    for j in range(len(many) - 1, -1, -1):
        label = last[j] if closes[j] else entered[j + 1][start[many[j + 1]]]
        end[many[j]], start[many[j]] = label, came[j][label]
    _paths(scores, begin, length, penalty, start, end, out)
    return out


def train(docs: DataFrame, keep: Column | None = None, sample: int = SAMPLE, bits: int = 18, sample_bytes: int = SAMPLE_BYTES) -> Model:
    """Fits on a sample of the rows with a language; ``keep`` may leave rows out (a held-out fold)."""
    ship(docs.sparkSession)
    rows = docs.where(F.col("lang").isNotNull() & F.col("text").isNotNull())
    rows = rows.where(keep) if keep is not None else rows
    n = rows.count()
    chance = lambda salt: F.xxhash64("doc_id", F.lit(salt))
    if n > sample:
        rows = rows.where(F.pmod(chance("sample"), F.lit(1 << 30)) < int(sample / n * (1 << 30)))
    rows = rows.select(F.col("text").cast("string").alias("text"), F.col("lang").cast("string").alias("lang"), chance("order").alias("order"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held = pa.Table.from_batches(list(up_to(batches, "text", sample_bytes)), pa.schema([("text", pa.string()), ("lang", pa.string())]))
        m = fit(held["text"].cast(pa.large_string()).combine_chunks(), held["lang"].to_pylist(), bits)
        for i, name in enumerate(m.languages):
            yield pa.RecordBatch.from_pydict({"lang": [name], "scores": [m.scores[:, i].tobytes()], "scripts": [m.scripts[:, i].tobytes()]})

    got = rows.repartition(1).sortWithinPartitions("order", "lang", "text").select("text", "lang").mapInArrow(run, "lang string, scores binary, scripts binary").collect()  # one row a language
    if not got:
        return fit([], [], bits)
    got.sort(key=lambda r: r.lang)
    return Model([r.lang for r in got], np.stack([np.frombuffer(r.scores, np.float32) for r in got], axis=1).copy(), np.stack([np.frombuffer(r.scripts, bool) for r in got], axis=1))


def _label(texts: pa.Array, model: Model) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    scores, start, end, first = word_scores(texts, model)
    return viterbi(scores, first, model.penalty), start, end, first, scores


def languages(docs: DataFrame, model: Model) -> DataFrame:
    """doc_id, lang_pred and score (the share of letters in that language) of every row."""
    shared = ship(docs.sparkSession).sparkContext.broadcast(model)
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        m, k = shared.value, len(shared.value.languages)
        for batch in parts(batches, "text", 2 << 20):
            if k:
                label, start, end, first, _ = _label(batch.column("text"), m)
                doc = np.repeat(np.arange(batch.num_rows), np.diff(first))
                share = np.bincount(doc * k + label, end - start, batch.num_rows * k).reshape(-1, k)
            else:
                share = np.zeros((batch.num_rows, 1))
            total = share.sum(axis=1)
            best = share.argmax(axis=1)
            names = np.array([*m.languages, "und"], dtype=object)[np.where(total > 0, best, k)]
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array(names, pa.string()), pa.array(share.max(axis=1) / np.maximum(total, 1))], ["doc_id", "lang_pred", "score"])

    return rows.mapInArrow(run, "doc_id long, lang_pred string, score double")


def language_spans(docs: DataFrame, model: Model) -> DataFrame:
    """doc_id, span, start and end (bytes in UTF-8), words and lang of every run of words of one language."""
    shared = ship(docs.sparkSession).sparkContext.broadcast(model)
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        m = shared.value
        for batch in parts(batches, "text", 2 << 20):
            if not m.languages:
                continue
            label, start, end, first, _ = _label(batch.column("text"), m)
            if not len(label):
                continue
            doc = np.repeat(np.arange(batch.num_rows), np.diff(first))
            new = np.r_[True, (label[1:] != label[:-1]) | (doc[1:] != doc[:-1])]
            at = np.flatnonzero(new)
            stop = np.append(at[1:], len(label))
            origin = text_bytes(batch.column("text"))[1][doc[at]]
            number = np.arange(len(at)) - np.searchsorted(doc[at], doc[at])
            yield pa.RecordBatch.from_arrays([batch.column("doc_id").take(pa.array(doc[at])), pa.array(number), pa.array(start[at] - origin), pa.array(end[stop - 1] - origin), pa.array(stop - at), pa.array([m.languages[i] for i in label[at]])], ["doc_id", "span", "start", "end", "words", "lang"])

    return rows.mapInArrow(run, "doc_id long, span long, start long, end long, words long, lang string")
