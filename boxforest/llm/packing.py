"""Harmonic packing of token sequences.

Lengths fall into reciprocal-capacity classes: class k holds pieces of C/(k+1) < length <= C/k tokens and
k of them fill one bin of capacity C. Every worker fills the bins of each class by itself; a bin is
complete as soon as it has k pieces. Pieces below C/M share one class, packed next-fit.

Documents may be cut. First whole bins are cut off; then, as long as the rest is over C/16 and not
within 1 % of a class's upper end, a piece of exactly C/k tokens for the largest such class: k of these
fill a bin without padding. What is left of a document is small, so it wastes little in its own class.

What a worker can't complete (fewer than k pieces per class) is brought together by class and group of
workers and filled again, then by class alone: with the root of the number of workers as the number of
groups, no task reads a class of all workers. The fewer than k pieces per class that still remain, a fixed
number, are packed next-fit, longest first.
"""

from __future__ import annotations

import math
import zlib

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import Workspace, blocks, give_back, id_and_text
from .tokens import END_ID, WordIds

CAPACITY, CLASSES, WHOLE, NEAR = 4096, 64, 16, 0.99
SCHEMA = "doc_id long, start long, length long, ids_crc32 long, doc_tokens long, sequence_id long, offset long, class int"


def cut(n: int, capacity: int = CAPACITY) -> list[int]:
    """Lengths of the pieces of a document of n tokens, in order."""
    out = [capacity] * (n // capacity)
    rest = n % capacity
    while rest:
        k = capacity // rest
        if rest <= capacity // WHOLE or rest >= NEAR * (capacity // k):
            out.append(rest)
            break
        piece = capacity // (k + 1)
        out.append(piece)
        rest -= piece
    return out


class Bins:
    """Open bins of one worker; ``put`` returns the pieces of a bin that became complete."""

    def __init__(self, capacity: int = CAPACITY):
        self.capacity, self.open, self.size = capacity, {}, {}

    def put(self, piece: tuple) -> list[tuple]:
        length = piece[2]
        k = min(self.capacity // length, CLASSES)
        waiting = self.open.setdefault(k, [])
        if k < CLASSES:
            waiting.append(piece)
            return self.open.pop(k) if len(waiting) == k else []
        full = []
        if self.size.get(k, 0) + length > self.capacity:
            full, self.open[k], self.size[k] = waiting, [], 0
        self.open[k].append(piece)
        self.size[k] = self.size.get(k, 0) + length
        return full

    def rest(self) -> list[tuple[int, list[tuple]]]:
        return sorted((k, v) for k, v in self.open.items() if v)


def _placed(pieces: list[tuple], sequence: int) -> list[tuple]:
    out, at = [], 0
    for p in pieces:
        out.append((*p[:5], sequence, at, 0))
        at += p[2]
    return out


def _batch(rows: list[tuple], ids: list[bytes] | None = None) -> pa.RecordBatch:
    names = [x.split()[0] for x in SCHEMA.split(", ")]
    cols = list(zip(*rows, strict=True)) if rows else [()] * 8
    return pa.RecordBatch.from_arrays([pa.array(c, pa.int32() if n == "class" else pa.int64()) for n, c in zip(names, cols, strict=True)], names)


def _refill(base: int, last: bool):
    """Fills bins from pieces of other workers; ``last``: closes what is left, longest first, next-fit."""

    def run(batches):
        bins, n, out = Bins(), base + (0 if last else TaskContext.get().partitionId() << 32), []
        kept: list[tuple] = []
        for batch in batches:
            for row in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                if last:
                    kept.append(row)
                elif full := bins.put(row):
                    out += _placed(full, n)
                    n += 1
        for k, left in bins.rest():
            out += [(*p[:5], -1, 0, k) for p in left]
        group, size = [], 0
        for row in sorted(kept, key=lambda r: (-r[2], r[0] is not None, r[0] or 0, r[1])):
            if size + row[2] > CAPACITY:
                out += _placed(group, n)
                n, group, size = n + 1, [], 0
            group.append(row)
            size += row[2]
        out += _placed(group, n)
        yield _batch(out)

    return run


def pack(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", tokenizer: str | None = None, end_id: int = END_ID) -> DataFrame:
    """One row per piece: doc_id, start, length, ids_crc32, doc_tokens, sequence_id, offset.

    Null, empty and blank texts are one token (the end id). Every input row is a document of its own,
    repeated rows and null ids included. An empty table gives an empty result. Other columns are not
    read. The assignment depends on how the input is split over tasks, not on the order of tasks.
    """
    work = Workspace(docs.sparkSession, "packing")

    def first(batches):
        words, bins, n = WordIds(tokenizer, end_id), Bins(), TaskContext.get().partitionId() << 32
        for batch in batches:
            texts, doc_ids = batch.column("text"), batch.column("doc_id").to_pylist()
            for here in blocks(texts):
                out = []
                ids, ends = words.encode(texts[here])
                data, begin = memoryview(ids.astype("<u4").view(np.uint8)), 0
                for doc_id, end in zip(doc_ids[here], ends.tolist(), strict=True):
                    at = 0
                    for length in cut(end - begin):
                        piece = data[4 * (begin + at) : 4 * (begin + at + length)]
                        full = bins.put((doc_id, at, length, zlib.crc32(piece), end - begin))
                        at += length
                        if full:
                            out += _placed(full, n)
                            n += 1
                    begin = end
                yield _batch(out)
        worker = TaskContext.get().partitionId()  # stands in the offset of what is left
        yield _batch([(*p[:5], -1, worker, k) for k, left in bins.rest() for p in left])
        del words
        give_back()

    done = work.write(id_and_text(docs, id_col, text_col).mapInArrow(first, SCHEMA), "first")
    left = done.where("sequence_id < 0")
    groups = math.isqrt(1 + (left.agg(F.max("offset")).first()[0] or 0))
    some = work.write(left.repartition(F.col("class"), F.col("offset") % groups).mapInArrow(_refill(1 << 60, False), SCHEMA), "groups")
    again = work.write(some.where("sequence_id < 0").repartition(F.col("class")).mapInArrow(_refill(2 << 60, False), SCHEMA), "again")
    last = again.where("sequence_id < 0").coalesce(1).mapInArrow(_refill(3 << 60, True), SCHEMA)
    full = done.unionByName(some).unionByName(again).where("sequence_id >= 0")
    return full.unionByName(last).drop("class")
