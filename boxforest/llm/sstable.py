"""Token ids in sorted-string-table shards.

A shard holds documents in ascending key order. Layout::

    block*   zstd of its entries, then crc32; entry: varint shared | rest | value bytes, key suffix, value
    index    per block: u16 key length, last key, u64 offset, u32 length
    bloom    bits of a Bloom filter over the keys
    footer   u64 index offset, u64 bloom offset, u64 entries, u64 tokens, u32 blocks, u8 id width, magic

A key starts with 0 for a null id, else with 1 and the id as big-endian 64 bits with the sign flipped, so
that bytes sort as ids do. A key's shared prefix with the one before it in its block is left out. A value
is the ids, two bytes each if all are below 65,536, four otherwise. ``lookup`` reads the footer, asks the
filter, bisects the index and scans one block.
"""

from __future__ import annotations

import bisect
import struct
import zlib

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import Workspace, blocks, give_back, id_and_text
from .tokens import END_ID, AtomicFile, WordIds, open_fs

BLOCK, PROBES, BITS = 1 << 16, 7, 10
MAGIC = b"BFSSTAB1"
FOOTER = "<QQQQIB8s"


def key_of(doc_id: int | None) -> bytes:
    return b"\0" if doc_id is None else b"\1" + struct.pack(">Q", (doc_id + (1 << 63)) & ((1 << 64) - 1))


def id_of(key: bytes) -> int | None:
    return None if key[0] == 0 else struct.unpack(">Q", key[1:])[0] - (1 << 63)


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


def _probes(key: bytes, bits: int):
    import xxhash

    h = xxhash.xxh3_128_intdigest(key)
    a, b = h >> 64, h & ((1 << 64) - 1) | 1
    return [(a + i * b) % bits for i in range(PROBES)]


class Writer:
    """Keys must come in ascending order; equal keys keep their order."""

    def __init__(self, folder_uri: str, name: str, width: int = 2):
        import zstandard

        self.file, self.width, self.pack = AtomicFile(folder_uri, name), width, zstandard.ZstdCompressor(level=1).compress
        self.block, self.last, self.index, self.keys, self.tokens = bytearray(), b"", [], [], 0

    def add(self, key: bytes, value: bytes) -> None:
        """``value``: the ids in ``width`` bytes each."""
        last = self.last if self.block else b""
        shared = next((i for i, (x, y) in enumerate(zip(last, key)) if x != y), min(len(last), len(key)))
        self.block += _varint(shared) + _varint(len(key) - shared) + _varint(len(value)) + key[shared:] + value
        self.last = key
        self.keys.append(key)
        self.tokens += len(value) // self.width
        if len(self.block) >= BLOCK:
            self._flush()

    def _flush(self) -> None:
        if self.block:
            data = self.pack(bytes(self.block))
            data += struct.pack("<I", zlib.crc32(data))
            self.index.append((self.last, self.file.write(data), len(data)))
            self.block = bytearray()

    def close(self) -> str:
        self._flush()
        at = self.file.write(b"".join(struct.pack("<H", len(k)) + k + struct.pack("<QI", o, n) for k, o, n in self.index))
        bits = max(64, -(-BITS * len(self.keys) // 8) * 8)
        filt = np.zeros(bits, np.uint8)
        for k in self.keys:
            filt[_probes(k, bits)] = 1
        bloom = self.file.write(np.packbits(filt).tobytes())
        self.file.write(struct.pack(FOOTER, at, bloom, len(self.keys), self.tokens, len(self.index), self.width, MAGIC))
        return self.file.commit()


class Reader:
    def __init__(self, folder_uri: str, name: str):
        fs, folder = open_fs(folder_uri)
        self.file = fs.open_input_file(f"{folder}/{name}")
        size = self.file.size()
        foot = self.file.read_at(struct.calcsize(FOOTER), size - struct.calcsize(FOOTER))
        self.index_at, self.bloom_at, self.entries, self.tokens, self.blocks, self.width, magic = struct.unpack(FOOTER, foot)
        if magic != MAGIC:
            raise ValueError(f"{name}: not a table, or cut short")
        self.bloom_len = size - struct.calcsize(FOOTER) - self.bloom_at
        raw, at, self.index = self.file.read_at(self.bloom_at - self.index_at, self.index_at), 0, []
        for _ in range(self.blocks):
            (n,) = struct.unpack_from("<H", raw, at)
            self.index.append((raw[at + 2 : at + 2 + n], *struct.unpack_from("<QI", raw, at + 2 + n)))
            at += 14 + n

    def _entries(self, offset: int, length: int):
        import zstandard

        data = self.file.read_at(length, offset)
        body = data[:-4]
        if len(data) != length or struct.unpack("<I", data[-4:])[0] != zlib.crc32(body):
            raise ValueError(f"damaged block at {offset}")
        body = zstandard.ZstdDecompressor().decompress(body)
        at, key = 0, b""
        while at < len(body):
            shared, at = _read_varint(body, at)
            rest, at = _read_varint(body, at)
            size, at = _read_varint(body, at)
            key = key[:shared] + body[at : at + rest]
            at += rest
            value = body[at : at + size]
            at += size
            yield key, value if self.width == 4 else np.frombuffer(value, "<u2").astype("<u4").tobytes()

    def scan(self):
        for _, offset, length in self.index:
            yield from self._entries(offset, length)

    def may_have(self, doc_id: int | None) -> bool:
        bits = np.unpackbits(np.frombuffer(self.file.read_at(self.bloom_len, self.bloom_at), np.uint8))
        return bool(bits[_probes(key_of(doc_id), len(bits))].all())

    def lookup(self, doc_id: int | None) -> list[bytes]:
        """Ids of every document with this id, in file order; empty if there is none."""
        key, found = key_of(doc_id), []
        if not self.blocks or not self.may_have(doc_id):
            return found
        for last, offset, length in self.index[bisect.bisect_left([x[0] for x in self.index], key) :]:
            found += [v for k, v in self._entries(offset, length) if k == key]
            if last > key:
                break
        return found


def write_shards(docs: DataFrame, work: Workspace, folder_uri: str, id_col: str = "doc_id", text_col: str = "text", tokenizer: str | None = None, end_id: int = END_ID) -> DataFrame:
    """Encodes all rows and writes them in ascending id order; one row per shard: shard, name, entries, tokens.

    Null ids come first. Null and empty texts are the end id alone. Rows with equal ids are in an order
    that their token ids settle; a hot id may span shards. The number of shards follows the session's shuffle partitions.
    An id takes two bytes if the tokenizer's vocabulary and ``end_id`` allow it, four otherwise.
    """
    width = 2 if WordIds(tokenizer, end_id).largest < 1 << 16 else 4

    def encode(batches):
        words = WordIds(tokenizer, end_id)
        for batch in batches:
            texts = batch.column("text")
            for at in blocks(texts):
                ids, ends = words.encode(texts[at])
                places = (np.concatenate(([0], ends)) * width).astype(np.int64)
                data = pa.LargeBinaryArray.from_buffers(pa.large_binary(), len(ends), [None, pa.py_buffer(places), pa.py_buffer(ids.astype(f"<u{width}"))])
                yield pa.RecordBatch.from_arrays([batch.column("doc_id")[at], data.cast(pa.binary())], ["doc_id", "ids"])
        del words
        give_back()

    # ids are a fraction of the text's size, so they are what is moved and sorted
    base = work.write(id_and_text(docs, id_col, text_col).mapInArrow(encode, "doc_id long, ids binary"), "ids", "zstd")
    first = F.asc_nulls_first("doc_id")
    ordered = base.repartitionByRange(first, F.xxhash64("ids")).sortWithinPartitions(first, F.xxhash64("ids"))

    def run(batches):
        shard = TaskContext.get().partitionId()
        out, name = None, f"shard-{shard:06d}.sst"
        for batch in batches:
            for doc_id, ids in zip(batch.column("doc_id").to_pylist(), batch.column("ids"), strict=True):
                out = out or Writer(folder_uri, name, width)
                out.add(key_of(doc_id), ids.as_py())
        if out:
            out.close()
            yield pa.RecordBatch.from_arrays([pa.array([shard]), pa.array([name]), pa.array([len(out.keys)]), pa.array([out.tokens])], ["shard", "name", "entries", "tokens"])

    return ordered.mapInArrow(run, "shard long, name string, entries long, tokens long")


def read_shards(shards: list, folder_uri: str, spark) -> DataFrame:
    """Per document, from the files: doc_id, start, n_tokens, ids_crc32. ``shards``: rows of ``write_shards``."""
    at, rows = 0, []
    for s in sorted(shards, key=lambda s: s.shard):
        rows.append((s.shard, s.name, at))
        at += s.tokens
    plan = spark.createDataFrame(rows, "shard long, name string, start long")
    plan = plan.repartition(max(1, len(rows)), "shard") if rows else plan

    def run(batches):
        for batch in batches:
            for name, start in zip(batch.column("name").to_pylist(), batch.column("start").to_pylist(), strict=True):
                out: list[tuple] = []
                for key, ids in Reader(folder_uri, name).scan():
                    out.append((id_of(key), start, len(ids) // 4, zlib.crc32(ids)))
                    start += len(ids) // 4
                cols = zip(*out, strict=True)
                yield pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in cols], ["doc_id", "start", "n_tokens", "ids_crc32"])

    return plan.mapInArrow(run, "doc_id long, start long, n_tokens long, ids_crc32 long")


def round_trip(docs: DataFrame) -> DataFrame:
    """Writes shards of all rows to a new shared folder and describes the documents as read back."""
    work = Workspace(docs.sparkSession, "sstable")
    folder = f"{work.path}/shards"
    shards = write_shards(docs, work, folder).collect()  # one row per shard
    return read_shards(shards, folder, docs.sparkSession)
