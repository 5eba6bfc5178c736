"""Media columns: archives in a folder, written and read by a Spark data source.

``media_archive`` writes rows (name, payload) as tar archives and reads them back. Reading plans byte
ranges over the archives from their sizes alone; a range covers the members whose headers begin in it. A
sidecar next to each archive holds the offset of the first member at or after every mebibyte, so a task
seeks to its range; without a sidecar it walks the headers from the archive's start. Payloads stream in
Arrow batches of bounded size. A member that can't be read is tried again by its offset, with a newly
opened file, without touching its neighbours; after the last attempt its row carries the error instead
of the payload. Behind a header that stays unreadable the walk goes on record by record to the next valid
header, so every member with a valid header comes back; one row with the error stands for that stretch. Each member's CRC is kept in its header and checked.

A write adds archives with names of their own, which appear when the whole write is committed; an aborted
write leaves none, and mode ``overwrite`` removes the archives that were there before. Names of over 100
bytes are kept in extended headers.

Media here are 8-bit grey images, 64 samples a row, in PNG: lossless, and equal texts give equal files.
"""

from __future__ import annotations

import hashlib
import struct
import time
import uuid
import zlib
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql.datasource import DataSource, DataSourceArrowWriter, DataSourceReader, InputPartition, WriterCommitMessage

from .common import Workspace, id_and_text, map_arrow
from .tokens import AtomicFile, open_fs

WIDTH, RECORD, MEBI = 64, 512, 1 << 20
RANGE_BYTES, BATCH_BYTES, ATTEMPTS = 16 * MEBI, 8 * MEBI, 3
PNG = b"\x89PNG\r\n\x1a\n"


# --- images


def to_payload(text: str | None) -> tuple[int, bytes]:
    """Number of UTF-8 bytes, and these with zeros up to a positive multiple of 64."""
    raw = (text or "").encode("utf-8", "surrogatepass")
    return len(raw), raw + bytes(max(WIDTH, -(-len(raw) // WIDTH) * WIDTH) - len(raw))


def _chunk(kind: bytes, data: bytes) -> bytes:
    return struct.pack(">I", len(data)) + kind + data + struct.pack(">I", zlib.crc32(kind + data))


def encode_png(payload: bytes, n_bytes: int) -> bytes:
    """An 8-bit grey image of 64 samples a row; the unpadded length is a text chunk."""
    rows = np.frombuffer(payload, np.uint8).reshape(-1, WIDTH)
    lines = np.zeros((len(rows), WIDTH + 1), np.uint8)  # each row begins with filter type 0
    lines[:, 1:] = rows
    head = struct.pack(">IIBBBBB", WIDTH, len(rows), 8, 0, 0, 0, 0)
    return PNG + _chunk(b"IHDR", head) + _chunk(b"tEXt", b"n_bytes\0%d" % n_bytes) + _chunk(b"IDAT", zlib.compress(lines.tobytes(), 1)) + _chunk(b"IEND", b"")


def decode_png(data: bytes) -> tuple[int, bytes]:
    """(unpadded length, samples) of what ``encode_png`` made; checks every chunk."""
    if data[:8] != PNG:
        raise ValueError("not a PNG")
    at, parts, n_bytes, shape = 8, [], -1, None
    while at < len(data):
        (n,) = struct.unpack_from(">I", data, at)
        kind, body = data[at + 4 : at + 8], data[at + 8 : at + 8 + n]
        if struct.unpack_from(">I", data, at + 8 + n)[0] != zlib.crc32(kind + body):
            raise ValueError("damaged chunk")
        at += 12 + n
        if kind == b"IHDR":
            w, h, depth, colour = struct.unpack_from(">IIBB", body)
            if (w, depth, colour) != (WIDTH, 8, 0):
                raise ValueError("another kind of image")
            shape = (h, w + 1)
        elif kind == b"tEXt" and body.startswith(b"n_bytes\0"):
            n_bytes = int(body[8:])
        elif kind == b"IDAT":
            parts.append(body)
    lines = np.frombuffer(zlib.decompress(b"".join(parts)), np.uint8).reshape(shape)
    if lines[:, 0].any():
        raise ValueError("another row filter")
    return n_bytes, lines[:, 1:].tobytes()


def feature(payload: bytes) -> str:
    """Average hash over an 8 x 8 raster of block means, mean sample and entropy in bits."""
    rows = np.frombuffer(payload, np.uint8).reshape(-1, WIDTH)
    counts = np.bincount(rows.ravel(), minlength=256)
    p = counts[counts > 0] / rows.size
    cut = np.arange(8) * len(rows) // 8
    columns = rows.reshape(len(rows), 8, 8).sum(axis=2, dtype=np.int64)
    if len(rows) >= 8:
        sums, n = np.add.reduceat(columns, cut, axis=0), np.diff(np.append(cut, len(rows))) * 8
    else:  # fewer rows than blocks: a row stands for several
        sums, n = columns[cut], np.full(8, 8)
    means = sums / n[:, None]
    bits = np.packbits(means > means.mean()).tobytes().hex()
    return f"{bits}:{rows.mean():.3f}:{-(p * np.log2(p)).sum():.3f}"


# --- archives


def tar_header(name: str, size: int, crc: int) -> bytes:
    """A ustar header without time or owner; the payload's CRC is the owner's name. A name of over 100 bytes
    is in an extended header before it."""
    raw, kind = name.encode("utf-8", "surrogatepass"), b"0"
    if len(raw) <= 100:
        return _ustar(raw, size, crc, kind)
    n = len(raw) + 7  # digits of the record's length count too
    n += len(str(n + len(str(n))))
    more = b"%d path=%s\n" % (n, raw)
    return _ustar(b"name", len(more), zlib.crc32(more), b"x") + more + bytes(-len(more) % RECORD) + _ustar(raw[:100], size, crc, kind)


def _ustar(name: bytes, size: int, crc: int, kind: bytes) -> bytes:
    head = bytearray(RECORD)
    head[0:100] = name.ljust(100, b"\0")
    head[100:108], head[108:116], head[116:124] = b"0000644\0", b"0000000\0", b"0000000\0"
    head[124:136], head[136:148] = b"%011o\0" % size if size < 8**11 else b"\x80" + size.to_bytes(11, "big"), b"00000000000\0"
    head[156:157], head[257:265] = kind, b"ustar\x0000"
    head[265:273] = b"%08x" % crc
    head[148:156] = b" " * 8
    head[148:156] = b"%06o\0 " % sum(head)
    return bytes(head)


def parse_header(head: bytes) -> tuple[bytes, str, int, int | None]:
    """(kind, name, size, crc if known); ValueError if damaged."""
    if len(head) < RECORD or head[257:262] != b"ustar" or int(head[148:156].strip(b" \0") or b"0", 8) != sum(head[:148]) + 256 + sum(head[156:]):
        raise ValueError("damaged header")
    size = int.from_bytes(head[125:136], "big") if head[124] & 128 else int(head[124:136].strip(b" \0") or b"0", 8)
    owner = head[265:297].rstrip(b"\0")
    crc = int(owner, 16) if len(owner) == 8 and not owner.strip(b"0123456789abcdef") else None
    return head[156:157], head[:100].rstrip(b"\0").decode("utf-8", "surrogatepass"), size, crc


def read_header(f, at: int) -> tuple[str, int, int | None, int]:
    """(name, size, crc if known, offset of the payload) of the member at ``at``."""
    kind, name, size, crc = parse_header(f.read_at(RECORD, at))
    if kind == b"x":
        more = f.read_at(size, at + RECORD)
        if len(more) != size or crc is not None and zlib.crc32(more) != crc:
            raise ValueError("damaged extended header")
        at += span(size)
        _, name, size, crc = parse_header(f.read_at(RECORD, at))
        while more:
            n = int(more[: more.index(b" ")])
            key, _, value = more[more.index(b" ") + 1 : n - 1].partition(b"=")
            name, more = value.decode("utf-8", "surrogatepass") if key == b"path" else name, more[n:] if n > 0 else b""
    return name, size, crc, at + RECORD


def next_header(f, at: int, end: int) -> int:
    """Offset of the first valid header at or after ``at``, by records; ``end`` if there is none before."""
    while at < end:
        data = f.read_at(min(MEBI, end - at + RECORD), at)
        for i in range(0, len(data) - RECORD + 1, RECORD):
            if at + i < end and data[i + 257 : i + 262] == b"ustar":
                try:
                    parse_header(data[i : i + RECORD])
                    return at + i
                except ValueError:
                    pass
        if len(data) < RECORD:
            break
        at += len(data) // RECORD * RECORD
    return end


def span(size: int) -> int:
    return RECORD + -(-size // RECORD) * RECORD


class MediaArchive(DataSource):
    """Options: path (folder), range_bytes, attempts."""

    @classmethod
    def name(cls) -> str:
        return "media_archive"

    def schema(self) -> str:
        return "name string, archive string, offset long, size long, payload binary, attempts int, error string"

    def reader(self, schema) -> DataSourceReader:
        return ArchiveReader(self.options)

    def writer(self, schema, overwrite: bool) -> DataSourceArrowWriter:
        return ArchiveWriter(self.options["path"], overwrite)


@dataclass
class Range(InputPartition):
    archive: str
    start: int
    end: int


@dataclass
class Written(WriterCommitMessage):
    files: list  # (temporary path, name), the archive last
    members: int


class ArchiveReader(DataSourceReader):
    def __init__(self, options):
        self.path = options["path"]
        self.range_bytes, self.attempts = int(options.get("range_bytes", RANGE_BYTES)), int(options.get("attempts", ATTEMPTS))

    def partitions(self) -> list[Range]:
        from pyarrow import fs

        system, folder = open_fs(self.path)
        files = [f for f in system.get_file_info(fs.FileSelector(folder, allow_not_found=True)) if f.path.endswith(".tar") and not f.base_name.startswith(".")]
        return [Range(f.path, at, min(at + self.range_bytes, f.size)) for f in sorted(files, key=lambda f: f.path) for at in range(0, f.size, self.range_bytes)] or [Range("", 0, 0)]

    def open(self, archive: str):
        return open_fs(self.path)[0].open_input_file(archive)

    def first_member(self, archive: str, start: int) -> int:
        """Offset of the first member at or after ``start``, or of one before it from which to walk."""
        if start == 0:
            return 0
        try:
            with open_fs(self.path)[0].open_input_file(archive + ".idx") as f:
                marks = np.frombuffer(f.read(), "<u8")
        except (OSError, ValueError):  # none, or damaged
            return 0
        return int(marks[min(start // MEBI, len(marks) - 1)]) if len(marks) else 0

    def tried(self, archive: str, fn):
        """(result of ``fn`` on the opened archive, attempts, error), each attempt with a newly opened file."""
        error = ""
        for attempt in range(1, self.attempts + 1):
            try:
                with self.open(archive) as f:
                    return fn(f), attempt, None
            except (OSError, ValueError) as e:
                error = f"{type(e).__name__}: {e}"
                time.sleep(0.05 * (attempt - 1))
        return None, self.attempts, error

    def member(self, f, archive: str, at: int, wanted: bool) -> tuple[tuple, int]:
        """((name, size, payload, attempts, error), offset at which members go on); the payload if ``wanted``."""

        def payload(f, size, crc, data_at):
            data = f.read_at(size, data_at)
            if len(data) != size or crc is not None and zlib.crc32(data) != crc:
                raise ValueError("payload cut short or damaged")
            return data

        tries = 1
        try:
            head = read_header(f, at)
        except (OSError, ValueError):
            head, tries, error = self.tried(archive, lambda f: read_header(f, at))
            if head is None:
                return ("", -1, None, tries, error), next_header(f, at + RECORD, f.size())
        name, size, crc, data_at = head
        on, data, error = data_at + span(size) - RECORD, None, None
        if wanted:
            try:
                data = payload(f, size, crc, data_at)
            except (OSError, ValueError):
                data, tries, error = self.tried(archive, lambda f: payload(f, size, crc, data_at))
        return (name, size, data, tries, error), on

    def read(self, part: Range):
        rows, held = [], 0
        names = ["name", "archive", "offset", "size", "payload", "attempts", "error"]
        kinds = [pa.string(), pa.string(), pa.int64(), pa.int64(), pa.binary(), pa.int32(), pa.string()]

        def batch():
            return pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*rows, strict=True), kinds, strict=True)], names)

        if not part.archive:
            return
        at = self.first_member(part.archive, part.start)
        with self.open(part.archive) as f:
            while at < part.end:
                if at + 2 * RECORD >= f.size() and not f.read_at(2 * RECORD, at).strip(b"\0"):
                    break  # the end of the archive
                (name, size, payload, tries, error), on = self.member(f, part.archive, at, at >= part.start)
                if at >= part.start:
                    rows.append((name, part.archive, at, size, payload, tries, error))
                    held += len(payload or b"")
                at = on
                if held >= BATCH_BYTES or len(rows) >= 2000:
                    yield batch()
                    rows, held = [], 0
        if rows:
            yield batch()


class ArchiveWriter(DataSourceArrowWriter):
    """One archive and sidecar per task, under hidden names until the write is committed."""

    def __init__(self, path: str, overwrite: bool = False):
        self.path, self.overwrite = path, overwrite

    def write(self, iterator):
        name, marks, out, n = f"part-{TaskContext.get().partitionId():06d}-{uuid.uuid4().hex}.tar", [], None, 0
        for batch in iterator:
            for member, payload in zip(batch.column("name"), batch.column("payload"), strict=True):
                out = out or AtomicFile(self.path, name)
                payload = payload.as_py() or b""
                while len(marks) * MEBI <= out.at:
                    marks.append(out.at)
                out.write(tar_header(member.as_py() or "", len(payload), zlib.crc32(payload)) + payload + bytes(-len(payload) % RECORD))
                n += 1
        if not out:
            return Written([], 0)
        out.write(bytes(2 * RECORD))
        side = AtomicFile(self.path, name + ".idx")
        side.write(np.array(marks, "<u8").tobytes())
        return Written([(x.close(), x.path) for x in (side, out)], n)

    def commit(self, messages) -> None:
        from pyarrow import fs

        system, folder = open_fs(self.path)
        old = [f.path for f in system.get_file_info(fs.FileSelector(folder, allow_not_found=True)) if f.path.endswith((".tar", ".tar.idx")) and not f.base_name.startswith(".")] if self.overwrite else []
        for m in messages:
            for temp, path in m.files if m else ():
                system.move(temp, path)
        for path in old:
            system.delete_file(path)

    def abort(self, messages) -> None:
        system = open_fs(self.path)[0]
        for m in messages:
            for temp, _ in m.files if m else ():
                system.delete_file(temp)


# --- the operator


def store(docs: DataFrame, folder_uri: str, id_col: str = "doc_id", text_col: str = "text") -> None:
    """Writes every text as one image member; members are named by id and place in the task."""

    def images(batch):
        ids, texts = batch.column("doc_id").to_pylist(), batch.column("text")
        for at in range(0, len(ids), 512):
            part = ids[at : at + 512]
            files = []
            for t in texts.slice(at, 512):
                n, payload = to_payload(t.as_py())
                files.append(encode_png(payload, n))
            yield pa.RecordBatch.from_arrays([pa.array([f"{'null' if i is None else i}.png" for i in part]), pa.array(files, pa.binary())], ["name", "payload"])

    docs.sparkSession.dataSource.register(MediaArchive)
    map_arrow(id_and_text(docs, id_col, text_col), images, "name string, payload binary").write.format("media_archive").mode("append").save(folder_uri)


def features(spark, folder_uri: str) -> DataFrame:
    """Per stored member: doc_id, n_bytes, payload_bytes, payload_sha256, tail_crc32, media_bytes,
    media_sha256, feature, error. A member that can't be read keeps its id and error, the rest null."""
    spark.dataSource.register(MediaArchive)
    members = spark.read.format("media_archive").load(folder_uri)
    names = ["doc_id", "n_bytes", "payload_bytes", "payload_sha256", "tail_crc32", "media_bytes", "media_sha256", "feature", "error"]
    kinds = [pa.int64(), pa.int64(), pa.int64(), pa.string(), pa.int64(), pa.int64(), pa.string(), pa.string(), pa.string()]

    def run(batch):
        out = []
        for name, data, error in zip(batch.column("name").to_pylist(), batch.column("payload"), batch.column("error").to_pylist(), strict=True):
            stem = name.removesuffix(".png")
            doc_id, data = (None if stem in ("null", "") else int(stem)), data.as_py()
            if data is None:
                out.append((doc_id, *[None] * 7, error))
                continue
            n, payload = decode_png(data)
            out.append((doc_id, n, len(payload), hashlib.sha256(payload).hexdigest(), zlib.crc32(payload[-WIDTH:]), len(data), hashlib.sha256(data).hexdigest(), feature(payload), None))
        return pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*out, strict=True) if out else [()] * 9, kinds, strict=True)], names)

    schema = "doc_id long, n_bytes long, payload_bytes long, payload_sha256 string, tail_crc32 long, media_bytes long, media_sha256 string, feature string, error string"
    return map_arrow(members.select("name", "payload", "error"), run, schema)


def round_trip(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Stores every row's text and describes it as read back; one row per input row.

    Null and empty texts are one row of 64 zeros. Repeated rows are stored each; a null id stays null. An
    empty table writes nothing and gives an empty result. Other columns are not read.
    """
    work = Workspace(docs.sparkSession, "media")
    store(docs, f"{work.path}/archives", id_col, text_col)
    return features(docs.sparkSession, f"{work.path}/archives")
