"""Token ids in length-delimited binary records.

A shard is a file of records in ascending ``doc_id`` order:

    u64 length | u32 masked checksum of the length | payload | u32 masked checksum of the payload

all little-endian. The payload is i64 doc_id, u8 flags (1: doc_id is null,
2: ids take four bytes, else two), u32 number of ids, ids. A checksum is
CRC-32, rotated right by 15 bits plus a constant, so that a record that holds
checksums itself isn't mistaken. Beside each shard lies an index of u64 record
offsets (and the end of the file), for reads in any order.

Which files count is said by a manifest table alone: a task that runs again
writes files of another name, and those of the lost one are never read.

Defined cases: a null text is empty and has the end id only; rows of equal
doc_id follow each other, by text; null doc_ids come first; a table without
rows gives none; further columns are ignored.
"""

from __future__ import annotations

import json
import os
import struct
import uuid
import zlib
from collections.abc import Iterable, Iterator

import numpy as np
import pyarrow as pa
from pyarrow import fs
from pyspark import TaskContext
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .shared import new_path, ship, stored

_MASK = 0xA282EAD8
_HEAD, _BODY = "<QI", "<qBI"
MANIFEST = "shard string, first_id long, n_records long, n_ids long, n_bytes long"
_CACHE_WORDS, _LONG_WORD, _TOGETHER = 500_000, 64, 2000


def masked(data: bytes) -> int:
    crc = zlib.crc32(data)
    return (((crc >> 15) | (crc << 17)) + _MASK) & 0xFFFFFFFF


def frame(payload: bytes) -> bytes:
    length = struct.pack("<Q", len(payload))
    return b"".join((length, struct.pack("<I", masked(length)), payload, struct.pack("<I", masked(payload))))


class WordEncoder:
    """Ids of texts by a tokenizer that never joins across white space: each distinct word is encoded once."""

    def __init__(self, path: str, end_id: int):
        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        from tokenizers import Tokenizer

        self.tokenizer = Tokenizer.from_file(path)
        self.wide = max(self.tokenizer.get_vocab_size(), end_id + 1) > 1 << 16
        self.kind = np.dtype("<u4" if self.wide else "<u2")
        self.end = np.array([end_id], self.kind).tobytes()
        self.known: dict[str, bytes] = {"": b""}
        ends = self.tokenizer.encode("\0", add_special_tokens=False).ids
        self.zero = ends[0] if len(ends) == 1 else None
        self.cut = self._cut()
        self.model, self.pieces = self.tokenizer.model, {}

    def _cut(self):
        """Finds the pieces of a plain ASCII word as the file's own steps do; None if those are others than lower case and one pattern."""
        import regex

        steps = json.loads(self.tokenizer.to_str())
        before, split = ([s["type"] for s in (steps[k] or {}).get(many, [])] for k, many in (("normalizer", "normalizers"), ("pre_tokenizer", "pretokenizers")))
        if before != ["NFC", "Replace", "Lowercase"] or split != ["Split", "ByteLevel"]:
            return None
        pattern = steps["pre_tokenizer"]["pretokenizers"][0]
        whole = pattern["behavior"] == "Removed" and pattern["invert"] and "Regex" in pattern["pattern"]
        return regex.compile(pattern["pattern"]["Regex"]).findall if whole else None

    def _piece(self, piece: str) -> bytes:
        if piece not in self.pieces:
            if len(self.pieces) > _CACHE_WORDS:
                self.pieces.clear()
            self.pieces[piece] = np.array([t.id for t in self.model.tokenize(piece)], self.kind).tobytes()
        return self.pieces[piece]

    def _learn(self, words: list[str]) -> None:
        """Encodes new words: plain ASCII ones piece by piece, as pieces repeat more than words do. The others go
        many as one text, with a zero character between them: its id marks where each ends."""
        if self.cut:
            for w in words:
                if w.isascii() and w.isprintable() and "<|" not in w:
                    self.known[w] = b"".join(map(self._piece, self.cut(w.lower())))
            words = [w for w in words if w not in self.known]
        plain = [w for w in words if "\0" not in w] if self.zero is not None else []
        for i in range(0, len(plain), _TOGETHER):
            some = plain[i : i + _TOGETHER]
            ids = np.array(self.tokenizer.encode_batch_fast([" \0 ".join(some)], add_special_tokens=False)[0].ids, self.kind)
            ends = np.flatnonzero(ids == self.zero) * self.kind.itemsize
            data, gap = ids.tobytes(), self.kind.itemsize
            self.known.update(zip(some, (data[a:b] for a, b in zip([0, *(ends + gap).tolist()], [*ends.tolist(), len(data)], strict=True)), strict=True))
        odd = words if self.zero is None else [w for w in words if "\0" in w]
        for w, e in zip(odd, self.tokenizer.encode_batch_fast(odd, add_special_tokens=False), strict=True):
            self.known[w] = np.array(e.ids, self.kind).tobytes()

    def __call__(self, texts: Iterable[str | None]) -> Iterator[bytes]:
        """The ids of each text and the end id, as little-endian integers."""
        for text in texts:
            words = (text or "").replace("\n", " ").split(" ")
            new = [w for w in set(words) if w not in self.known]
            if new:
                if len(self.known) + len(new) > _CACHE_WORDS:
                    self.known = {"": b""}
                    new = [w for w in set(words) if w]
                self._learn(new)
            yield b"".join(map(self.known.__getitem__, words)) + self.end
            for w in new:
                if len(w) > _LONG_WORD:
                    del self.known[w]


_ENCODERS: dict[tuple[str, int], WordEncoder] = {}


def _encoder(path: str, end_id: int) -> WordEncoder:
    if (path, end_id) not in _ENCODERS:
        _ENCODERS[path, end_id] = WordEncoder(path, end_id)
    return _ENCODERS[path, end_id]


def write_records(docs: DataFrame, tokenizer: str, folder: str | None = None, end_id: int = 1) -> DataFrame:
    """Encodes every text and writes the shards; returns the stored manifest.

    ``docs`` needs ``doc_id`` and ``text``. Shards follow ``doc_id`` by range, so
    no task holds more than its own shard, and of that one record at a time.
    """
    spark = ship(docs.sparkSession)
    folder = folder or new_path(spark, "records")

    def write(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encode, out, at, ids, first, index = _encoder(tokenizer, end_id), None, 0, 0, None, []
        store, base = fs.FileSystem.from_uri(folder)
        name = f"shard-{TaskContext.get().partitionId():06d}-{uuid.uuid4().hex}"
        for batch in batches:
            doc_ids = batch.column(0).to_pylist()
            if out is None:
                store.create_dir(base, recursive=True)
                out, first = store.open_output_stream(f"{base}/{name}.rec", buffer_size=1 << 20), doc_ids[0]
            for doc_id, data in zip(doc_ids, encode(t.as_py() for t in batch.column(1)), strict=True):
                n = len(data) // encode.kind.itemsize
                record = frame(struct.pack(_BODY, doc_id or 0, (doc_id is None) | encode.wide << 1, n) + data)
                index.append(at)
                out.write(record)
                at += len(record)
                ids += n
        if out is not None:
            out.close()
            with store.open_output_stream(f"{base}/{name}.idx") as f:
                f.write(np.array([*index, at], "<u8").tobytes())
            yield pa.RecordBatch.from_pydict({"shard": [f"{folder}/{name}"], "first_id": [first], "n_records": [len(index)], "n_ids": [ids], "n_bytes": [at]}, pa.schema([("shard", pa.string()), *((c, pa.int64()) for c in ("first_id", "n_records", "n_ids", "n_bytes"))]))

    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    rows = rows.repartitionByRange("doc_id").sortWithinPartitions("doc_id", "text")
    return stored(rows.mapInArrow(write, MANIFEST), "manifest")


def _payload(data: bytes) -> tuple[int | None, np.ndarray]:
    doc_id, flags, n = struct.unpack_from(_BODY, data)
    ids = np.frombuffer(data, "<u4" if flags & 2 else "<u2", n, struct.calcsize(_BODY))
    return None if flags & 1 else doc_id, ids.astype("<u4")


def _one(f: pa.NativeFile, shard: str) -> bytes | None:
    head = f.read(struct.calcsize(_HEAD))
    if not head:
        return None
    length, crc = struct.unpack(_HEAD, head)
    if masked(head[:8]) != crc:
        raise ValueError(f"{shard}: the length of a record is damaged")
    data = f.read(length + 4)
    if len(data) != length + 4 or masked(data[:-4]) != int.from_bytes(data[-4:], "little"):
        raise ValueError(f"{shard}: a record is damaged")
    return data[:-4]


def scan_shard(shard: str) -> Iterator[tuple[int | None, np.ndarray]]:
    """(doc_id, ids) of all records of a shard in order, checked."""
    store, path = fs.FileSystem.from_uri(f"{shard}.rec")
    with store.open_input_stream(path, buffer_size=1 << 20) as f:
        while (data := _one(f, shard)) is not None:
            yield _payload(data)


def read_at(shard: str, numbers: Iterable[int]) -> Iterator[tuple[int | None, np.ndarray]]:
    """(doc_id, ids) of the records with these numbers, in the order asked for, by the index."""
    store, path = fs.FileSystem.from_uri(f"{shard}.rec")
    with store.open_input_file(path) as f, store.open_input_file(path[:-4] + ".idx") as index:
        for i in numbers:
            index.seek(8 * i)
            f.seek(int.from_bytes(index.read(8), "little"))
            yield _payload(_one(f, shard))


def read_records(manifest: DataFrame) -> DataFrame:
    """doc_id, start (ids before the document), n_tokens and ids_crc32 of every record, from the files.

    The manifest has one row a shard, so its running sum fits one task.
    """
    before = Window.orderBy(F.col("first_id").asc_nulls_first(), "shard").rowsBetween(Window.unboundedPreceding, -1)
    shards = manifest.withColumn("start", F.coalesce(F.sum("n_ids").over(before), F.lit(0)))
    names = ("doc_id", "start", "n_tokens", "ids_crc32")

    def read(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for shard, start in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                rows: list[tuple] = []
                for doc_id, ids in scan_shard(shard):
                    rows.append((doc_id, start, len(ids), zlib.crc32(ids.tobytes())))
                    start += len(ids)
                    if len(rows) == 10_000:
                        yield _table(rows, names)
                        rows = []
                yield _table(rows, names)

    # a number of partitions is given, lest they be merged to one for their few bytes: a row stands for a file
    spread = shards.select("shard", "start").repartition(max(1, min(manifest.count(), 20_000)), "shard")
    return spread.mapInArrow(read, "doc_id long, start long, n_tokens long, ids_crc32 long")


def _table(rows: list[tuple], names: tuple[str, ...]) -> pa.RecordBatch:
    columns = list(zip(*rows, strict=True)) or [()] * len(names)
    return pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in columns], list(names))
