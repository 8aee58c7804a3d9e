"""Mixing sources to target weights by fixed-length blocks.

The words of each source, its documents in a pseudorandom order, are one stream
that is cut into blocks of ``block`` words. A target in words becomes a quota of
blocks. Output shards of ``shard`` slots draw how many slots each source gets
from a multinomial with the quotas as weights, given that all shards together use them up,
so each shard mixes all sources and the totals come out at the quotas; each shard's draw is made by the task that fills it. The j-th slot of a source takes block ``p(j mod B)`` of its B
blocks, ``p`` a pseudorandom permutation of their numbers for each pass
``j div B``; slots and blocks meet in a join on (source, block).

A permutation is a keyed four-round exchange of the two halves of the number's
bits, repeated until the result is below B; so no list of numbers is shuffled or
held.

Offsets of documents in the streams come from two sums: documents are dealt by a
hash of id and text into about sqrt(n) groups, summed up in each (source, group), and the groups
in each source. Rows equal in id, source and text are one row with a number until they have their offsets, so neither a
task nor a group holds a source or all copies of a row.

Targets: sources by code point, null last, have weights 1, 2, 3, 1, 2, 3, ... and
share all words; a target stops at ``most`` times its source's size, and the excess is
shared again by weight until none is above. The driver holds one row a source.

Defined cases: a null or empty text has size 0 and none is taken; a source of
size 0 has target 0; rows of equal ``doc_id`` count each; further columns are
ignored or, in ``mixed_documents``, kept.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .shared import ship, stored
from .words import mix, parts, split_words

BLOCK, SHARD, SEED = 128, 4096, 17
_WORD = r"[\x20\x09-\x0D]+"


def n_words(text) -> F.Column:
    """The number of ``[^\\x20\\x09-\\x0D]+`` in a text; 0 for null."""
    pieces = F.size(F.split(text, _WORD))
    edge = lambda c: F.ascii(c).isin(0x20, 9, 10, 11, 12, 13).cast("int")
    count = pieces - edge(F.left(text, F.lit(1))) - edge(F.right(text, F.lit(1)))
    return F.when(text.isNull() | (text == "") | ~text.rlike(r"[^\x20\x09-\x0D]"), 0).otherwise(count).cast("long")


def targets(sizes: list[tuple[str | None, int]], weights: tuple[int, ...] = (1, 2, 3), most: float = 3.0) -> dict[str | None, float]:
    """The target of each source, from (source, size)."""
    order = sorted(sizes, key=lambda x: (x[0] is None, x[0] or ""))
    weight = {s: float(weights[i % len(weights)]) for i, (s, _) in enumerate(order)}
    size = dict(order)
    fixed: dict[str | None, float] = {}
    left, free = float(sum(size.values())), [s for s, _ in order]
    while free:
        total = sum(weight[s] for s in free)
        over = [s for s in free if left * weight[s] / total >= most * size[s]]
        if not over:
            return fixed | {s: left * weight[s] / total for s in free}
        for s in over:
            fixed[s] = most * size[s]
        left -= sum(most * size[s] for s in over)
        free = [s for s in free if s not in fixed]
    return fixed


def _split(counts: np.ndarray, n: int, rng: np.random.Generator) -> np.ndarray:
    """How many of each kind are among ``n`` drawn from ``counts`` without putting back (near 2^30 and over by its normal limit)."""
    out, left = np.zeros(len(counts), np.int64), int(counts.sum())
    for i, c in enumerate(int(x) for x in counts):
        rest = left - c
        if left < 10**9:
            got = int(rng.hypergeometric(c, rest, n)) if c and n else 0
        else:
            mean = n * (c / left)
            got = round(rng.normal(mean, (mean * (rest / left) * ((left - n) / (left - 1))) ** 0.5))
            got = min(max(got, n - rest, 0), c, n)
        out[i], n, left = got, n - got, rest
    return out


def shard_counts(quota: np.ndarray, shard: int, number: int, seed: int) -> tuple[np.ndarray, np.ndarray]:
    """Slots of each source in output shard ``number``, and in all before it.

    Multinomial draws of all shards, given that they use up the quotas, are split in halves from the top: a node of
    that tree has a generator of its own, so each shard finds its counts alone, in as many steps as the tree has levels.
    """
    counts, before = quota.astype(np.int64), np.zeros(len(quota), np.int64)
    low, high = 0, -(-int(counts.sum()) // shard)
    while high - low > 1:
        middle = (low + high) // 2
        first = _split(counts, (middle - low) * shard, np.random.Generator(np.random.PCG64([seed, low, high])))
        if number < middle:
            counts, high = first, middle
        else:
            counts, before, low = counts - first, before + first, middle
    return counts, before


def draw_shards(quota: np.ndarray, shard: int, seed: int) -> Iterator[np.ndarray]:
    """Slots of each source in one output shard after another, until the quotas are used up."""
    for number in range(-(-int(quota.sum()) // shard)):
        yield shard_counts(quota, shard, number, seed)[0]


def permuted(i: np.ndarray, size: np.ndarray, key: np.ndarray) -> np.ndarray:
    """Where the permutation with this key of ``range(size)`` takes ``i``, element by element."""
    bits = np.maximum(np.ceil(np.log2(np.maximum(size, 2))).astype(np.int64), 2)
    half = ((bits + 1) // 2).astype(np.uint64)
    mask = (np.uint64(1) << half) - np.uint64(1)
    out, todo = i.astype(np.uint64), np.arange(len(i))
    while len(todo):
        h, m, k = half[todo], mask[todo], key[todo].astype(np.uint64)
        left, right = out[todo] >> h, out[todo] & m
        for r in range(4):
            left, right = right, left ^ (mix(mix(right + np.uint64(r + 1)) ^ k) & m)
        out[todo] = left << h | right
        todo = todo[out[todo] >= size[todo].astype(np.uint64)]
    return out.astype(np.int64)


class Mix:
    """The plan of a mix of ``docs`` (doc_id, text, source)."""

    def __init__(self, docs: DataFrame, block: int = BLOCK, shard: int = SHARD, seed: int = SEED, weights: tuple[int, ...] = (1, 2, 3), most: float = 3.0):
        spark = self.spark = ship(docs.sparkSession)
        self.block, self.shard, self.seed = block, shard, seed
        sized = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("source").cast("string").alias("source"), n_words(F.col("text").cast("string")).alias("size"), F.xxhash64(F.col("text").cast("string")).alias("text"))
        sized = self.sized = stored(sized, "sizes")
        per = [(r.source, r.n or 0) for r in sized.groupBy("source").agg(F.sum("size").alias("n")).collect()]
        self.targets = targets(per, weights, most)
        n_docs = sized.count()
        rows = []
        for i, (s, n) in enumerate(sorted(per, key=lambda x: (x[0] is None, x[0] or ""))):
            blocks = -(-n // block)
            quota = min(round(self.targets[s] * blocks / n), int(most * blocks)) if n else 0
            rows.append((i, s, n, self.targets[s], blocks, quota))
        self.sources = rows
        table = spark.createDataFrame(rows, "sid int, source string, source_size long, target double, blocks long, quota long")
        groups = max(1, round(max(n_docs, 1) ** 0.5))
        alike = sized.groupBy("doc_id", "source", "size", "text").agg(F.count("*").alias("copies"))
        rows = alike.join(F.broadcast(table.select("sid", "source", "source_size", "target")), alike.source.eqNullSafe(table.source)).drop(table.source)
        rows = rows.withColumn("group", F.pmod(F.xxhash64("doc_id", "text", F.lit(seed)), F.lit(groups)))
        sums = rows.groupBy("sid", "group").agg(F.sum(F.col("size") * F.col("copies")).alias("n"))
        before = Window.partitionBy("sid").orderBy("group").rowsBetween(Window.unboundedPreceding, -1)
        sums = sums.select("sid", "group", F.coalesce(F.sum("n").over(before), F.lit(0)).alias("base"))
        inside = Window.partitionBy("sid", "group").orderBy("doc_id", "size", "text").rowsBetween(Window.unboundedPreceding, -1)
        rows = rows.withColumn("at", F.coalesce(F.sum(F.col("size") * F.col("copies")).over(inside), F.lit(0))).join(sums, ["sid", "group"])
        rows = rows.withColumn("copy", F.explode(F.sequence(F.lit(0).cast("long"), F.col("copies") - 1))).withColumn("at", F.col("at") + F.col("copy") * F.col("size"))
        #: doc_id, source, size, source_size, target, sid, a hash of the text and the document's first word in its source's stream
        self.documents = rows.select("doc_id", "source", "size", "source_size", "target", "sid", "text", (F.col("base") + F.col("at")).alias("offset"))

    def slots(self) -> DataFrame:
        """shard, sid, pass and block of every slot of the output, and its place in the shard.

        Their number grows with the corpus, though the runs that they come from are few: joins with them are hinted to sort, lest they be broadcast.
        """
        blocks, quota = (np.array([r[i] for r in self.sources], np.int64) for i in (4, 5))
        seed, shard = self.seed, self.shard

        def place(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for batch in batches:
                for h in batch.column(0).to_pylist():
                    counts, before = shard_counts(quota, shard, h, seed)
                    sid = np.repeat(np.arange(len(counts)), counts)
                    j = np.arange(len(sid)) - np.repeat(np.cumsum(counts) - counts, counts) + before[sid]
                    turn = j // blocks[sid]
                    key = mix(mix(np.uint64(seed) + sid.astype(np.uint64) * np.uint64(1 << 32)) + turn.astype(np.uint64))
                    at = permuted(j % blocks[sid], blocks[sid], key)
                    yield pa.RecordBatch.from_arrays([pa.array(np.full(len(sid), h)), pa.array(sid.astype(np.int32)), pa.array(turn), pa.array(at), pa.array(mix(key ^ j.astype(np.uint64)).view(np.int64))], ["shard", "sid", "pass", "block", "place"])

        n = -(-int(quota.sum()) // shard)
        shards = self.spark.range(0, n, 1, max(1, min(n, 4 * self.spark.sparkContext.defaultParallelism)))
        return shards.mapInArrow(place, "shard long, sid int, pass long, block long, place long")

    def pieces(self) -> DataFrame:
        """doc_id, source and text hash, sid, block, offset, and which words of the document (from, to) the block holds."""
        b = self.block
        spans = self.documents.where("size > 0").withColumn("block", F.explode(F.sequence(F.expr(f"offset div {b}"), F.expr(f"(offset + size - 1) div {b}"))))
        low, high = F.greatest(F.col("block") * b, F.col("offset")), F.least((F.col("block") + 1) * b, F.col("offset") + F.col("size"))
        return spans.select("doc_id", "source", "text", "sid", "block", "offset", (low - F.col("offset")).alias("from"), (high - F.col("offset")).alias("to"))

    def taken(self) -> DataFrame:
        """doc_id, size, source_size, target and taken of every document."""
        used = self.slots().groupBy("sid", "block").agg(F.count("*").alias("times"))
        words = self.pieces().join(used.hint("merge"), ["sid", "block"]).groupBy("sid", "offset", "doc_id").agg(F.sum((F.col("to") - F.col("from")) * F.col("times")).alias("taken"))
        rows = self.documents.join(words.select(F.col("sid").alias("s"), F.col("offset").alias("o"), F.col("doc_id").alias("d"), "taken"), F.col("sid").eqNullSafe(F.col("s")) & (F.col("offset") == F.col("o")) & F.col("doc_id").eqNullSafe(F.col("d")) & (F.col("size") > 0), "left")
        return rows.select("doc_id", "size", "source_size", "target", F.coalesce("taken", F.lit(0)).cast("long").alias("taken"))


def taken_words(docs: DataFrame, **options) -> DataFrame:
    """doc_id, size, source_size, target (of its source) and taken words of every document."""
    return Mix(docs, **options).taken()


def mixed_blocks(docs: DataFrame, **options) -> DataFrame:
    """The mix itself: shard, place, sid, block and doc_id, from, to of the pieces that each slot holds, by a join on the block."""
    plan = Mix(docs, **options)
    return plan.slots().hint("merge").join(plan.pieces().drop("offset", "source", "text"), ["sid", "block"])


def mixed_documents(docs: DataFrame, **options) -> DataFrame:
    """The columns of ``docs``: every document once for each pass that takes words of it, with the words taken.

    A pass that takes all of its words leaves the text as it is, else those taken are
    joined by one space; ``n_chars`` is set anew where it is a column. Rows of equal doc_id
    keep their own cuts; those of equal source and text too are numbered on both sides.
    """
    plan = Mix(docs, **options)
    pieces = plan.pieces().join(plan.slots().select("sid", "block", "pass").hint("merge"), ["sid", "block"])
    cut = pieces.groupBy("doc_id", "source", "text", "sid", "offset", "pass").agg(F.sort_array(F.collect_list(F.struct("from", "to"))).alias("cuts"))
    row = ["doc_id", "source", "text"]
    keyed = docs.withColumn("mix_row", F.struct(F.col("doc_id").cast("long").alias("doc_id"), F.col("source").cast("string").alias("source"), F.xxhash64(F.col("text").cast("string")).alias("text")))
    nth, number = F.lit(1), F.lit(1)
    if not plan.sized.where("size > 0").groupBy(*row).count().where("count > 1").isEmpty():
        nth = F.dense_rank().over(Window.partitionBy(*row).orderBy("offset"))
        others = [c for c, t in docs.dtypes if c not in row and "map<" not in t]
        number = F.row_number().over(Window.partitionBy("mix_row").orderBy(F.lit(0), *others))
    spans = cut.select(F.struct(*row).alias("cut_row"), nth.alias("cut_nth"), "pass", F.col("cuts.from").alias("cut_from"), F.col("cuts.to").alias("cut_to"))
    keyed = keyed.withColumn("mix_nth", number)
    rows = keyed.join(spans, (keyed["mix_row"] == spans["cut_row"]) & (keyed["mix_nth"] == spans["cut_nth"]))
    at = docs.columns.index("text")
    names = [f"c{i}" for i in range(len(docs.columns))]
    rows = rows.select(*[docs[c].alias(n) for c, n in zip(docs.columns, names, strict=True)], "cut_from", "cut_to")
    schema = ", ".join(f"{n} {docs.schema[i].dataType.simpleString()}" for i, n in enumerate(names))
    chars = next((n for n, c in zip(names, docs.columns, strict=True) if c == "n_chars"), None)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in parts(batches, names[at]):
            texts = batch.column(names[at])
            words = split_words(texts, hashed=False)
            out = texts.to_pylist()
            for i, (a, b) in enumerate(zip(batch.column("cut_from").to_pylist(), batch.column("cut_to").to_pylist(), strict=True)):
                first, last = int(words.first[i]), int(words.first[i + 1])
                if sum(b) - sum(a) < last - first:
                    keep = [j for x, y in zip(a, b, strict=True) for j in range(first + x, first + y)]
                    out[i] = b" ".join(words.data[words.start[j] : words.end[j]].tobytes() for j in keep).decode("utf-8", "replace")
            columns = {n: batch.column(n) for n in names} | {names[at]: pa.array(out, pa.string())}
            if chars:
                columns[chars] = pa.array([len(t) for t in out], batch.column(chars).type)
            yield pa.RecordBatch.from_arrays(list(columns.values()), names)

    return rows.mapInArrow(run, schema).toDF(*docs.columns)
