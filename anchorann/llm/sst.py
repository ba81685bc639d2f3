"""Token ids in sorted-string-table shards.

A shard file holds documents in ascending key order:

    blocks   entries (shared key bytes, other key bytes, value bytes as varints; key rest; value), with the
             whole key at every RESTART-th entry; then the offsets of these, their number; compressed
    index    for each block its last key, offset, stored length and crc32
    filter   Bloom filter over all keys
    footer   fixed length: places of index and filter, counts, id width, magic

Keys are the ids as 9 bytes that sort as the ids do, null first. Values are ids as little-endian
integers. A look-up asks the filter, searches the index, then a block's restart points. Shards follow
one another in key order, so the manifest (one row a shard) is the index of the whole data set; the rows of an id
that very many rows have may go on in the next shard.

Files are written under another name and moved into place: a task that runs twice leaves one file.
Null texts count as empty (the end id alone); repeated ids keep all their rows, in the order of their texts'
hashes; empty tables give shards
without entries or no shards.
"""

from __future__ import annotations

import struct
import zlib
from bisect import bisect_left
from collections.abc import Iterator

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from . import common
from .tokens import encode_arrow, encoder_of

MAGIC = b"ANCHSST1"
FOOTER = "<QIQIQQBB8s"
BLOCK_BYTES = 64 * 1024
RESTART = 16
BLOOM_BITS, BLOOM_HASHES = 10, 7

MANIFEST = "shard int, path string, n_docs long, n_tokens long, first_id long, last_id long, n_bytes long"


def key_of(doc_id: int | None) -> bytes:
    return b"\0" * 9 if doc_id is None else b"\1" + (doc_id + (1 << 63)).to_bytes(8, "big")


def id_of(key: bytes) -> int | None:
    return None if key[0] == 0 else int.from_bytes(key[1:], "big") - (1 << 63)


def varint(n: int) -> bytes:
    out = bytearray()
    while n > 127:
        out.append(n & 127 | 128)
        n >>= 7
    out.append(n)
    return bytes(out)


def read_varint(data: bytes, at: int) -> tuple[int, int]:
    n = shift = 0
    while True:
        b = data[at]
        at += 1
        n |= (b & 127) << shift
        if b < 128:
            return n, at
        shift += 7


def bloom_places(key: bytes, bits: int) -> list[int]:
    h = zlib.crc32(key) | zlib.crc32(b"b" + key) << 32
    a, b = h & 0xFFFFFFFF, (h >> 32) | 1
    return [(a + i * b) % bits for i in range(BLOOM_HASHES)]


def filesystem(path: str):
    """The file system and the path in it; any that pyarrow knows (file, hdfs, s3, gs, ...)."""
    from pyarrow import fs

    return fs.FileSystem.from_uri(path if "://" in path or path.startswith("file:") else f"file://{path}")


class Writer:
    """Writes one shard; add() keys in ascending order, then close()."""

    def __init__(self, stream, width: int) -> None:
        import zstandard

        self.stream, self.width, self.offset = stream, width, 0
        self.compress = zstandard.ZstdCompressor(level=1).compress
        self.index: list[tuple[bytes, int, int, int]] = []
        self.keys: list[bytes] = []
        self.n_tokens = 0
        self.start()

    def start(self) -> None:
        self.block, self.restarts, self.size, self.entries, self.last = [], [], 0, 0, b""

    def add(self, key: bytes, value: bytes) -> None:
        shared = 0
        if self.entries % RESTART == 0:
            self.restarts.append(self.size)
        else:
            while shared < len(key) and key[shared] == self.last[shared]:
                shared += 1
        entry = varint(shared) + varint(len(key) - shared) + varint(len(value)) + key[shared:]
        self.block += [entry, value]
        self.size += len(entry) + len(value)
        self.entries += 1
        self.last = key
        if not self.keys or self.keys[-1] != key:
            self.keys.append(key)
        self.n_tokens += len(value) // self.width
        if self.size >= BLOCK_BYTES:
            self.flush()

    def write(self, data: bytes) -> tuple[int, int]:
        at = self.offset
        self.stream.write(data)
        self.offset += len(data)
        return at, len(data)

    def flush(self) -> None:
        if self.entries:
            self.block.append(struct.pack(f"<{len(self.restarts) + 1}I", *self.restarts, len(self.restarts)))
            data = self.compress(b"".join(self.block))
            self.index.append((self.last, *self.write(data), zlib.crc32(data)))
            self.start()

    def close(self, n_docs: int) -> int:
        self.flush()
        index = self.write(b"".join(struct.pack("<9sQII", *x) for x in self.index))
        bits = max(64, len(self.keys) * BLOOM_BITS)
        bloom = bytearray((bits + 7) // 8)
        for key in self.keys:
            for p in bloom_places(key, bits):
                bloom[p >> 3] |= 1 << (p & 7)
        places = self.write(struct.pack("<Q", bits) + bytes(bloom))
        self.write(struct.pack(FOOTER, *index, *places, n_docs, self.n_tokens, self.width, 0, MAGIC))
        return self.offset


class Reader:
    """Reads one shard: scan() gives all entries in order, get() those of one id."""

    def __init__(self, stream) -> None:
        import zstandard

        self.stream = stream
        self.expand = zstandard.ZstdDecompressor().decompress
        stream.seek(0, 2)
        end = stream.tell()
        at, length, b_at, b_length, self.n_docs, self.n_tokens, self.width, _, magic = struct.unpack(FOOTER, self.piece(end - struct.calcsize(FOOTER), struct.calcsize(FOOTER)))
        if magic != MAGIC:
            raise ValueError("not a shard of token ids")
        self.index = list(struct.iter_unpack("<9sQII", self.piece(at, length)))
        self.filter = self.piece(b_at, b_length)
        self.last_keys = [x[0] for x in self.index]

    def piece(self, at: int, length: int) -> bytes:
        self.stream.seek(at)
        return bytes(self.stream.read(length))

    def block(self, i: int) -> tuple[bytes, list[int], int]:
        _, at, length, crc = self.index[i]
        data = self.piece(at, length)
        if zlib.crc32(data) != crc:
            raise ValueError("damaged block")
        data = self.expand(data)
        (n,) = struct.unpack_from("<I", data, len(data) - 4)
        end = len(data) - 4 * (n + 1)
        return data, list(struct.unpack_from(f"<{n}I", data, end)), end

    def entries(self, data: bytes, at: int, end: int) -> Iterator[tuple[bytes, bytes]]:
        key = b""
        while at < end:
            shared, at = read_varint(data, at)
            other, at = read_varint(data, at)
            size, at = read_varint(data, at)
            key = key[:shared] + data[at : at + other]
            at += other
            yield key, data[at : at + size]
            at += size

    def scan(self) -> Iterator[tuple[int | None, bytes]]:
        for i in range(len(self.index)):
            data, _, end = self.block(i)
            for key, value in self.entries(data, 0, end):
                yield id_of(key), value

    def may_hold(self, key: bytes) -> bool:
        (bits,) = struct.unpack_from("<Q", self.filter)
        return all(self.filter[8 + (p >> 3)] >> (p & 7) & 1 for p in bloom_places(key, bits))

    def get(self, doc_id: int | None) -> list[bytes]:
        """Values of an id: none, one, or more where it is repeated."""
        key = key_of(doc_id)
        found: list[bytes] = []
        if not self.may_hold(key):
            return found
        for i in range(bisect_left(self.last_keys, key), len(self.index)):
            data, restarts, end = self.block(i)
            whole = lambda at: next(self.entries(data, at, end))[0]  # noqa: B023, E731
            first = max(0, bisect_left(restarts, key, key=whole) - 1)
            for k, value in self.entries(data, restarts[first], end):
                if k == key:
                    found.append(value)
                elif k > key:
                    return found
        return found


def write(docs: DataFrame, path: str, tokenizer: str, spaced: bool, end_id: int, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Encode and write docs to shards under path; the manifest, one row a shard, in key order."""

    def one_shard(arrow):
        import os

        import pyarrow as pa
        from pyspark import TaskContext

        task = TaskContext.get()
        encoder = encoder_of(tokenizer, spaced)
        end = end_id.to_bytes(encoder.width, "little")
        files, folder = filesystem(path)
        files.create_dir(folder, recursive=True)
        shard = task.partitionId()
        name = f"{folder}/shard-{shard:06d}.sst"
        writer = stream = first = last = None
        n = 0
        for batch in arrow:
            if not batch.num_rows:
                continue
            if writer is None:
                tried = f"{folder}/.{shard}-{task.taskAttemptId()}-{os.getpid()}"
                stream = files.open_output_stream(tried)
                writer = Writer(stream, encoder.width)
                first = batch.column(0)[0].as_py()
            ids, texts = batch.column(0).to_pylist(), batch.column(1)
            for a, packed in zip(ids, encode_arrow(encoder, texts), strict=True):
                writer.add(key_of(a), packed + end)
            n += len(ids)
            last = ids[-1]
        if writer is not None:
            size = writer.close(n)
            stream.close()
            files.move(tried, name)
            row = ([shard], [name], [n], [writer.n_tokens], [first], [last], [size])
            types = (pa.int32(), pa.string(), pa.int64(), pa.int64(), pa.int64(), pa.int64(), pa.int64())
            names = [x.split()[0] for x in MANIFEST.split(", ")]
            yield pa.RecordBatch.from_arrays([pa.array(v, t) for v, t in zip(row, types, strict=True)], names=names)

    keyed = docs.select(F.col(id_col).cast("long").alias("k"), F.col(text_col).alias("v"))
    # rows of one id follow in the order of their texts' hashes, so that every run writes the same; they may be dealt
    # to several shards, as a repeated id is cut by the hash as well
    order = [F.col("k").asc_nulls_first(), F.xxhash64("v")]
    ordered = keyed.repartitionByRange(*order).sortWithinPartitions(*order)
    return common.materialise(ordered.mapInArrow(one_shard, MANIFEST), "sst-manifest")


def read(manifest: DataFrame, path: str) -> DataFrame:
    """(doc_id, start, n_tokens, ids_crc32) of all entries of the manifest's shards; start counts over all shards."""

    def scan(arrow):
        import numpy as np
        import pyarrow as pa

        files, _ = filesystem(path)
        names = ["doc_id", "start", "n_tokens", "ids_crc32"]
        for batch in arrow:
            for name, start in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                with files.open_input_file(name) as stream:
                    reader = Reader(stream)
                    code = f"<u{reader.width}"
                    rows: list[list] = [[], [], [], []]
                    for doc_id, value in reader.scan():
                        ids = np.frombuffer(value, code)
                        for column, x in zip(rows, (doc_id, start, len(ids), zlib.crc32(ids.astype("<u4").tobytes())), strict=True):
                            column.append(x)
                        start += len(ids)
                        if len(rows[0]) >= 10_000:
                            yield pa.RecordBatch.from_arrays([pa.array(x, pa.int64()) for x in rows], names=names)
                            rows = [[], [], [], []]
                    yield pa.RecordBatch.from_arrays([pa.array(x, pa.int64()) for x in rows], names=names)

    before = Window.orderBy("shard").rowsBetween(Window.unboundedPreceding, -1)  # one row a shard
    starts = manifest.withColumn("start", F.coalesce(F.sum("n_tokens").over(before), F.lit(0)))
    spread = starts.select("path", "start").repartition(max(1, manifest.count()))
    return spread.mapInArrow(scan, "doc_id long, start long, n_tokens long, ids_crc32 long")
