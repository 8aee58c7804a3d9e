"""Benchmark passages in documents, also with other numbers, names and units.

A text becomes a row of template tokens: a word in lower case without the
punctuation around it, but a number is ``<num>``, a unit right after a number is ``<unit>`` and
a capitalised word inside a sentence is ``<name>``. Windows of ``window``
template tokens of the items are hash-joined with those of all documents. Hits of one
document and item at one distance (document position less item position) are
one alignment. Its runs, the longest stretches of equal template tokens, as long as a window at least and with as many plain
tokens, are judged one by one: a run counts if its slots are consistent, that is where the template has a placeholder, one
value of the item always meets one value of the document and the reverse,
so a question with new parameters is caught, and text that merely has
numbers and names in the same places is not. What lies outside the runs has no say: a document that goes on in its own
words after half of an item has leaked that half. A pair is a leak if its runs cover ``coverage`` of the item's tokens.

Windows of placeholders alone tell nothing and are left out (``literals``
plain tokens are asked for). An item shorter than ``window`` is one window of its own
length, if it has ``literals`` plain tokens.

Everything is a DataFrame expression. The items' windows are broadcast if their
number is below ``broadcast_windows`` (some 100 bytes each); beyond, the join is
shuffled. Windows are hashed to 64 bits; hits are compared token by token before they
count, so equal hashes of unequal windows do no harm. Only the hits go back to their
documents' words.

Defined cases: null and empty texts have no windows, neither as items nor as
documents; a row is known by its id and the hash of its text, so rows that share an id, or
have a null one, are items or documents each if their texts differ, and one if not; items of
equal text and other ids give a row each; a document that holds an item several times gives
one row; a null doc_id or item_id stays null in the result; further columns are ignored.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .shared import stored

WINDOW, COVERAGE, LITERALS, BROADCAST = 8, 0.5, 4, 500_000
#: Units of measure that may follow a number.
UNITS = [
    "mm", "cm", "m", "km", "mg", "g", "kg", "t", "ml", "l", "ms", "s", "min", "h", "hour", "hours", "minutes", "seconds", "day", "days", "week", "weeks", "year", "years", "kmh", "mph",
    "mile", "miles", "meter", "meters", "metre", "metres", "foot", "feet", "inch", "inches", "pound", "pounds", "dollar", "dollars", "euro", "euros", "cent", "cents", "percent", "kb", "mb", "gb", "tb", "w", "kw", "v", "hz",
]
_SPACE = r"\x20\x09-\x0D"
_MARKS = {"start": "\u0001", "name": "\u0002", "number": "\u0003", "unit": "\u0004"}


def words_of(text: Column) -> Column:
    """The words of a text in lower case, without punctuation around them; names, numbers and units begin with a mark."""
    start, name, number, unit = _MARKS.values()
    s = F.concat(F.lit("\n "), F.translate(F.coalesce(text, F.lit("")), "".join(_MARKS.values()), ""))
    s = F.regexp_replace(s, rf"([.!?:\n])[{_SPACE}\"'(\[]+(?=\p{{Lu}})", f"$1 {start}")  # the capital begins a sentence
    s = F.regexp_replace(s, rf"([{_SPACE}][\"'(\[]*)(?=\p{{Lu}}\p{{Ll}})", f"$1{name}")
    s = F.regexp_replace(s, rf"([{_SPACE}{start}][\"'(\[]*)(?=[+-]?[$€£]?\d)", f"$1{number}")
    s = F.regexp_replace(s, rf"({number}[^{_SPACE}]*[{_SPACE}]+)(?=(?i:{'|'.join(UNITS)})(?![\p{{L}}\p{{N}}]))", f"$1{unit}")
    split = rf"[.,;:!?\"')\]]*[{_SPACE}{start}]+[\"'(\[]*|[.,;:!?\"')\]]+$"
    return F.filter(F.split(F.lower(s), split), lambda w: w != "")


def _key(name: str) -> Column:
    """(id, text): what a row of documents or items is known by."""
    return F.struct(F.col(name).cast("long").alias("id"), F.xxhash64(F.col("text").cast("string")).alias("text"))


def _kind(word: Column) -> Column:
    """The template token: the mark of a placeholder, else the word."""
    return F.when(word < "\u0005", F.left(word, F.lit(1))).otherwise(word)


def _let(value: Column, body) -> Column:
    """``body`` of ``value``, which is worked out once: inside a lambda the optimiser would put its expression in each place."""
    return F.get(F.transform(F.array(value), body), F.lit(0))


def _windows(words: Column, size: Column | int) -> Column:
    """Hashes of the windows of ``size`` template tokens; none if there are fewer."""
    hashes = F.transform(words, lambda w: F.xxhash64(_kind(w)))
    window = lambda h: F.transform(F.sequence(F.lit(0), F.size(h) - size), lambda i: F.xxhash64(F.slice(h, i + 1, size)))
    return _let(hashes, lambda h: F.when(F.size(h) >= size, window(h)).otherwise(F.array().cast("array<bigint>")))


def item_windows(items: DataFrame, window: int = WINDOW, literals: int = LITERALS) -> DataFrame:
    """(item, words, size, at, h): the windows of the items that have enough plain tokens."""
    rows = items.select(_key("item_id").alias("item"), words_of(F.col("text").cast("string")).alias("words"))
    rows = rows.where(F.size("words") > 0).withColumn("size", F.least(F.size("words"), F.lit(window)))
    rows = rows.select("item", "words", "size", F.posexplode(_windows(F.col("words"), F.col("size"))).alias("at", "h"))
    plain = F.size(F.filter(F.slice("words", F.col("at") + 1, F.col("size")), lambda w: w >= "\u0005"))
    return rows.where(plain >= F.least(F.lit(literals), F.col("size")))


def _found(docs: DataFrame, items: DataFrame, window: int, coverage: float, literals: int, broadcast_windows: int) -> DataFrame:
    """The leaks with the keys of their document and item, doc and item."""
    found = stored(item_windows(items, window, literals), "items")
    sizes = sorted(r[0] for r in found.select("size").distinct().collect())  # at most ``window`` of them
    keys = found.select("h", "item", "at")
    small = found.count() <= broadcast_windows
    rows = docs.select(_key("doc_id").alias("doc"), F.col("text").cast("string").alias("text"))
    words = rows.select("doc", words_of(F.col("text")).alias("words"))
    if not sizes:
        return rows.where("false").select("doc", F.col("doc").alias("item"), F.lit(0).alias("n_tokens"), F.lit(0).alias("n_covered"), F.lit(0).alias("first_word"))
    placed = lambda words, n: F.transform(_windows(words, n), lambda h, pos: F.struct(pos.alias("pos"), h.alias("h")))
    every = _let(F.col("words"), lambda words: F.concat(*(placed(words, n) for n in sizes)))
    spread = F.inline(every) if len(sizes) > 1 else F.posexplode(_windows(F.col("words"), sizes[0])).alias("pos", "h")
    hits = words.select("doc", spread).join(F.broadcast(keys) if small else keys, "h")
    shifts = hits.select("doc", "item", (F.col("pos") - F.col("at")).alias("shift")).distinct()
    per_doc = stored(shifts.groupBy("doc").agg(F.collect_list(F.struct("item", "shift")).alias("shifts")), "hits")

    texts = found.select("item", F.col("words").alias("item_words")).dropDuplicates(["item"])
    pairs = rows.join(per_doc, "doc").select("doc", words_of(F.col("text")).alias("words"), "shifts")
    longest = texts.agg(F.max(F.size("item_words"))).first()[0]
    # only the words that an alignment compares go with it, not the whole document
    cut = lambda w: F.transform("shifts", lambda s: F.struct(s["item"].alias("item"), s["shift"].alias("shift"), F.slice(w, F.greatest(s["shift"], F.lit(0)) + 1, longest).alias("part")))
    pairs = pairs.select("doc", F.explode(_let(F.col("words"), cut)).alias("x"))
    pairs = pairs.select("doc", "x.*").join(F.broadcast(texts) if small else texts, "item")
    n = F.size("item_words")
    other = lambda i: F.get("part", i + F.least(F.col("shift"), F.lit(0)))
    same = F.filter(F.sequence(F.lit(0), n - 1), lambda i: _kind(F.get("item_words", i)) == _kind(other(i)))
    least = F.least(F.lit(window), n)
    begins = F.filter(F.sequence(F.lit(0), F.size("same") - 1), lambda k: (k == 0) | (F.get("same", k) - F.get("same", k - 1) > 1))
    cut = lambda at: F.transform(at, lambda k, i: F.slice("same", k + 1, F.coalesce(F.get(at, i + 1), F.size("same")) - k))
    plain = lambda run: F.size(F.filter(run, lambda i: F.get("item_words", i) >= "\u0005"))
    runs = F.filter(_let(begins, cut), lambda run: (F.size(run) >= least) & (plain(run) >= F.least(F.lit(literals), n)))
    slots = lambda run: F.array_distinct(F.transform(F.filter(run, lambda i: F.get("item_words", i) < "\u0005"), lambda i: F.struct(F.get("item_words", i).alias("a"), other(i).alias("b"))))
    steady = lambda x: (F.size(F.array_distinct(x["a"])) == F.size(x)) & (F.size(F.array_distinct(x["b"])) == F.size(x))
    pairs = pairs.withColumn("same", same).where(F.size("same") > 0).withColumn("same", F.flatten(F.filter(runs, lambda run: _let(slots(run), steady))))
    sure = pairs.where(F.size("same") > 0).groupBy("doc", "item").agg(F.array_distinct(F.flatten(F.collect_list("same"))).alias("same"), F.first(n).alias("n_tokens"), F.min("shift").alias("shift"))
    sure = sure.withColumn("n_covered", F.size("same")).where((F.col("n_covered") >= coverage * F.col("n_tokens")) & (F.col("n_covered") >= F.least(F.lit(window), F.col("n_tokens"))))
    return sure.select("doc", "item", "n_tokens", "n_covered", F.greatest("shift", F.lit(0)).alias("first_word"))


def leaks(docs: DataFrame, items: DataFrame, window: int = WINDOW, coverage: float = COVERAGE, literals: int = LITERALS, broadcast_windows: int = BROADCAST) -> DataFrame:
    """doc_id, item_id, n_tokens (of the item), n_covered and first_word (of the document) of every leak."""
    found = _found(docs, items, window, coverage, literals, broadcast_windows)
    return found.select(F.col("doc.id").alias("doc_id"), F.col("item.id").alias("item_id"), "n_tokens", "n_covered", "first_word")


def decontaminated(docs: DataFrame, items: DataFrame, window: int = WINDOW, coverage: float = COVERAGE, literals: int = LITERALS, broadcast_windows: int = BROADCAST) -> DataFrame:
    """The rows of ``docs`` that hold no leak."""
    bad = _found(docs, items, window, coverage, literals, broadcast_windows).select(F.col("doc").alias("bad")).distinct()
    return docs.join(bad, _key("doc_id") == bad["bad"], "left_anti")
