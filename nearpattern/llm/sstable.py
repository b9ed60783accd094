"""Operator 9, token ids in sorted-string-table files.

Documents are sorted by id over all files. A file holds blocks of entries, a block
index, a Bloom filter of the keys and a footer. Keys are 8 bytes that sort like
the ids; an entry keeps only what differs from the key before it in the block. A
reader finds the block by binary search in the index and scans that block.

    entry   shared (1 byte), rest of the key, ids (varint), ids little-endian
    index   for each block: first key, offset, length, entries, ids
    footer  offset and length of index and filter, entries, ids, width of an id,
            filter probes, crc32 of index and filter, magic

A null id sorts before all others (its key is 8 zero bytes, so the least BIGINT
can't be an id and raises) and is read back as null. Null texts are empty and hold the end
id only. Repeated ids are separate entries, and a lookup finds all of them. Very long
texts are one entry; other columns are not read. An empty table writes no file.

Every attempt of a task writes a file of its own, and only the attempts that
succeed are in the manifest, so a lost executor costs a rewrite and no more.
"""

from __future__ import annotations

import struct
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyarrow import fs
from pyspark import TaskContext
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from nearpattern.llm import tokens as K
from nearpattern.llm.common import fresh_path, narrow, small_batches, stage

BLOCK_BYTES = 64 << 10
BLOOM_BITS, BLOOM_PROBES = 10, 7
MAGIC = b"NPSSTAB1"
_FOOTER = struct.Struct("<QQQQQQBBII8s")
_INDEX = struct.Struct("<8sQIIQ")


def sort_key(doc_id: int | None) -> bytes:
    if doc_id == -(1 << 63):
        raise ValueError("the least BIGINT is the key of null ids")
    return ((doc_id if doc_id is not None else -(1 << 63)) + (1 << 63)).to_bytes(8, "big")


def from_key(key: bytes) -> int | None:
    return int.from_bytes(key, "big") - (1 << 63) if any(key) else None


def _varint(n: int) -> bytes:
    out = bytearray()
    while n > 127:
        out.append(n & 127 | 128)
        n >>= 7
    out.append(n)
    return bytes(out)


def _read_varint(data: bytes, at: int) -> tuple[int, int]:
    n = shift = 0
    while True:
        b = data[at]
        at += 1
        n |= (b & 127) << shift
        if b < 128:
            return n, at
        shift += 7


def _bloom_places(key: bytes, bits: int, probes: int) -> list[int]:
    a, b = zlib.crc32(key), zlib.crc32(key, 0x5BD1E995) | 1
    return [(a + i * b) % bits for i in range(probes)]


class Writer:
    """Writes entries in key order; memory holds one block, the index and the keys."""

    def __init__(self, sink: pa.NativeFile, width: int) -> None:
        self.sink, self.width = sink, width
        self.block, self.last, self.first = bytearray(), b"", b""
        self.index: list[bytes] = []
        self.keys: list[bytes] = []
        self.at = self.block_entries = self.block_ids = self.ids = 0

    def add(self, key: bytes, ids: np.ndarray) -> None:
        if not self.block:
            self.first, self.last = key, b""
        shared = next((i for i, (x, y) in enumerate(zip(self.last, key)) if x != y), len(self.last))
        self.block += bytes([shared]) + key[shared:] + _varint(len(ids)) + ids.astype(f"<u{self.width}").tobytes()
        self.last = key
        self.keys.append(key)
        self.block_entries += 1
        self.block_ids += len(ids)
        if len(self.block) >= BLOCK_BYTES:
            self._flush()

    def _flush(self) -> None:
        if self.block:
            self.sink.write(bytes(self.block))
            self.index.append(_INDEX.pack(self.first, self.at, len(self.block), self.block_entries, self.block_ids))
            self.at += len(self.block)
            self.ids += self.block_ids
            self.block, self.block_entries, self.block_ids = bytearray(), 0, 0

    def close(self) -> None:
        self._flush()
        bits = max(64, BLOOM_BITS * len(self.keys))
        bloom = bytearray((bits + 7) // 8)
        for key in self.keys:
            for p in _bloom_places(key, bits, BLOOM_PROBES):
                bloom[p >> 3] |= 1 << (p & 7)
        index = b"".join(self.index)
        self.sink.write(index + struct.pack("<Q", bits) + bytes(bloom))
        self.sink.write(_FOOTER.pack(self.at, len(index), self.at + len(index), 8 + len(bloom), len(self.keys), self.ids, self.width, BLOOM_PROBES, zlib.crc32(index), zlib.crc32(bytes(bloom)), MAGIC))
        self.sink.close()


class Reader:
    """Reads one file: all entries in order, or one key by Bloom filter and binary search."""

    def __init__(self, path: str) -> None:
        system, place = fs.FileSystem.from_uri(path if "://" in path or path.startswith("file:") else f"file://{path}")
        self.file = system.open_input_file(place)
        size = self.file.size()
        where, n, bloom_at, bloom_n, self.entries, self.ids, self.width, self.probes, index_sum, bloom_sum, magic = _FOOTER.unpack(self.file.read_at(_FOOTER.size, size - _FOOTER.size))
        if magic != MAGIC:
            raise ValueError(f"not a table file: {path}")
        index, bloom = self.file.read_at(n, where), self.file.read_at(bloom_n, bloom_at)
        self.bits, self.bloom = struct.unpack("<Q", bloom[:8])[0], bloom[8:]
        if zlib.crc32(index) != index_sum or zlib.crc32(self.bloom) != bloom_sum:
            raise ValueError(f"damaged table file: {path}")
        self.index = [_INDEX.unpack_from(index, i) for i in range(0, n, _INDEX.size)]

    def close(self) -> None:
        self.file.close()

    def _block(self, at: int, size: int) -> Iterator[tuple[bytes, np.ndarray]]:
        data, i, key = self.file.read_at(size, at), 0, b""
        while i < size:
            shared = data[i]
            key = key[:shared] + data[i + 1 : i + 9 - shared]
            n, i = _read_varint(data, i + 9 - shared)
            yield key, np.frombuffer(data, f"<u{self.width}", n, i)
            i += n * self.width

    def __iter__(self) -> Iterator[tuple[bytes, np.ndarray]]:
        for _, at, size, _, _ in self.index:
            yield from self._block(at, size)

    def get(self, doc_id: int | None) -> np.ndarray | None:
        """The ids of a document, or None; of a repeated id the first entry."""
        return next(iter(self.get_all(doc_id)), None)

    def get_all(self, doc_id: int | None) -> list[np.ndarray]:
        """The ids of every entry of a document: filter, binary search over blocks, scan of the blocks that can hold the key."""
        key = sort_key(doc_id)
        if not all(self.bloom[p >> 3] >> (p & 7) & 1 for p in _bloom_places(key, self.bits, self.probes)):
            return []
        low, high = 0, len(self.index)
        while low < high:
            middle = (low + high) // 2
            if self.index[middle][0] < key:
                low = middle + 1
            else:
                high = middle
        out = []
        for first, at, size, _, _ in self.index[max(0, low - 1) :]:
            if first > key:
                break
            out += [ids for found, ids in self._block(at, size) if found == key]
        return out


def write_table(docs: DataFrame, path: str, vocabulary: str | None = None, end_id: int = 2, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Writes all documents and returns the staged manifest: part, path, first_key, entries, ids. Parts are in key order."""
    spark = docs.sparkSession
    small_batches(spark, 500)
    vocabulary = vocabulary or K.vocabulary()

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encoder, writer, name = K.encoder(vocabulary), None, ""
        task = TaskContext.get()
        width = 2 if encoder.tokenizer.get_vocab_size() <= 1 << 16 and end_id < 1 << 16 else 4
        for batch in batches:
            keys, texts = batch.column(0).to_pylist(), batch.column(1).fill_null("")
            if writer is None and keys:
                name = f"{path}/part-{task.partitionId():06d}-{task.taskAttemptId()}.sst"
                system, place = fs.FileSystem.from_uri(name if "://" in name or name.startswith("file:") else f"file://{name}")
                system.create_dir(place.rpartition("/")[0], recursive=True)
                writer, first = Writer(system.open_output_stream(place), width), sort_key(keys[0])
            strings = texts.to_pylist()
            for a, b in K.text_runs(strings):
                for k, ids in zip(keys[a:b], encoder.encode(strings[a:b])):
                    writer.add(sort_key(k), np.append(ids, end_id))
        if writer is not None:
            writer.close()
            yield pa.RecordBatch.from_arrays([pa.array([task.partitionId()], pa.int32()), pa.array([name]), pa.array([first], pa.binary()), pa.array([len(writer.keys)]), pa.array([writer.ids])], names=["part", "path", "first_key", "entries", "ids"])

    rows = narrow(docs, id_col, text_col).toDF("doc_id", "text").select(F.col("doc_id").cast("bigint"), "text")
    ordered = rows.repartitionByRange("doc_id").sortWithinPartitions("doc_id")
    return stage(ordered.mapInArrow(kernel, "part int, path string, first_key binary, entries bigint, ids bigint"), "manifest")


def read_table_files(manifest: DataFrame) -> DataFrame:
    """doc_id, start, n_tokens and ids_crc32 of every entry, read back from the files."""
    before = Window.orderBy("part").rowsBetween(Window.unboundedPreceding, -1)  # one row a file
    files = manifest.select("part", "path", F.coalesce(F.sum("ids").over(before), F.lit(0)).alias("start"))

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for path, start in zip(batch.column(1).to_pylist(), batch.column(2).to_pylist()):
                reader, rows = Reader(path), []
                for key, ids in reader:
                    rows.append((from_key(key), start, len(ids), zlib.crc32(ids.astype("<u4").tobytes())))
                    start += len(ids)
                    if len(rows) == 5000:
                        yield pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in zip(*rows)], names=["doc_id", "start", "n_tokens", "ids_crc32"])
                        rows = []
                if rows:
                    yield pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in zip(*rows)], names=["doc_id", "start", "n_tokens", "ids_crc32"])
                reader.close()

    spread = files.repartition(max(1, manifest.count()))
    return spread.mapInArrow(kernel, "doc_id bigint, start bigint, n_tokens bigint, ids_crc32 bigint")


def round_trip(docs: DataFrame, vocabulary: str | None = None, end_id: int = 2) -> DataFrame:
    """Writes the files to the shared folder and reads them back."""
    return read_table_files(write_table(docs, fresh_path(docs.sparkSession, "tokens"), vocabulary, end_id))


def lookup(manifest: DataFrame, doc_id: int) -> list[int] | None:
    """One document's ids: the manifest leaves the last file that begins at or before the key, which is searched."""
    key = sort_key(doc_id)
    row = manifest.where(F.col("first_key") <= F.lit(key)).orderBy(F.col("first_key").desc(), F.col("part").desc()).first()
    found = Reader(row["path"]).get(doc_id) if row else None
    return None if found is None else found.tolist()
