"""What the operators share: the shared work folder, word splitting, hashing, labelled samples.

A *word* is a maximal run of characters other than space and the controls 0x09-0x0D. All of these are
single bytes in UTF-8 and ``bytes.split()`` cuts at exactly that set, so words are taken from the
encoded text; ``bytes.lower()`` likewise maps A-Z and nothing else.
"""

from __future__ import annotations

import ctypes
import re
import uuid
import zlib
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

WHITE = b" \t\n\x0b\x0c\r"
WORD_RE = r"[^\x20\x09-\x0D]+"
_MIX1, _MIX2 = np.uint64(0xBF58476D1CE4E5B9), np.uint64(0x94D049BB133111EB)
_GOLD = np.uint64(0x9E3779B97F4A7C15)


def shared_root(spark: SparkSession) -> str:
    """The folder that driver and executors share: ``spark.checkpoint.dir``. If unset, one of our own on a local
    master, where all tasks run in the driver's process; on a cluster that is an error."""
    root = spark.sparkContext.getConf().get("spark.checkpoint.dir") or spark.conf.get("spark.checkpoint.dir", None)
    if not root:
        if not re.fullmatch(r"local(\[[^\]]*\])?", spark.sparkContext.master):
            raise ValueError("spark.checkpoint.dir must name a folder that driver and executors share")
        root = "file:///tmp/checkpoints"
        if spark.sparkContext.getCheckpointDir() is None:
            spark.sparkContext.setCheckpointDir(root)
    return root.rstrip("/")


class Workspace:
    """Tables of one operator call in the shared folder: written once, reread by what follows.

    Written tables cut the lineage and survive the loss of executors; a folder name is never used twice.
    """

    made: list[tuple[SparkSession, str]] = []

    def __init__(self, spark: SparkSession, name: str):
        self.spark, self.path = spark, f"{shared_root(spark)}/boxforest/{name}-{uuid.uuid4().hex}"
        Workspace.made.append((spark, self.path))

    def write(self, df: DataFrame, table: str, compression: str | None = None) -> DataFrame:
        df.write.parquet(f"{self.path}/{table}", compression=compression)
        return self.spark.read.schema(df.schema).parquet(f"{self.path}/{table}")

    @classmethod
    def drop_since(cls, mark: int = 0) -> None:
        """Delete the folders made after the first ``mark`` ones; frames that read them end with this."""
        while len(cls.made) > mark:
            spark, path = cls.made.pop()
            p = spark._jvm.org.apache.hadoop.fs.Path(path)
            p.getFileSystem(spark._jsc.hadoopConfiguration()).delete(p, True)


def documents(spark: SparkSession, sf_dir: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/documents.parquet")


def id_and_text(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """The two columns that operators read, under fixed names, so that no other column can clash."""
    return docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string").alias("text"))


def fold(id_col: str, modulus: int):
    """crc32 of the id as text, modulo: the split of documents into folds (null ids: fold 0)."""
    return F.coalesce(F.crc32(F.col(id_col).cast("string").cast("binary")) % modulus, F.lit(0)).cast("int")


def fold_py(doc_id, modulus: int) -> int:
    return 0 if doc_id is None else zlib.crc32(str(doc_id).encode()) % modulus


def words_of(text: str | None) -> list[bytes]:
    return text.encode("utf-8", "surrogatepass").split() if text else []


BLOCK_BYTES = 2 << 20  # of text that is split at once


def blocks(column: pa.Array, size: int = BLOCK_BYTES) -> Iterator[slice]:
    """Slices of a column of texts, of about ``size`` bytes each; a longer text is a block of its own."""
    sizes = pc.fill_null(pc.binary_length(column), 0).to_numpy(zero_copy_only=False).astype(np.int64)
    group = np.cumsum(sizes) // size
    edges = [0, *(np.flatnonzero(np.diff(group)) + 1).tolist(), len(sizes)]
    for a, b in zip(edges, edges[1:]):
        if b > a:
            yield slice(a, b)


def split_words(texts: pa.Array, lower: bool = False) -> tuple[list[bytes], np.ndarray, np.ndarray]:
    """(distinct words, which of them each word of the texts is, where the words of each text end).

    Null and empty texts have no words; ``lower`` maps A-Z and nothing else.
    """
    texts = pc.fill_null(texts.cast(pa.string()), "")
    lists = pc.ascii_split_whitespace(pc.ascii_lower(texts) if lower else texts)
    coded = lists.flatten().dictionary_encode()
    distinct, at = coded.dictionary, coded.indices.to_numpy()
    ends = lists.offsets.to_numpy()[1:] - lists.offsets[0].as_py()
    if not len(distinct):
        return [], at, ends
    places = np.frombuffer(distinct.buffers()[1], np.int32)[distinct.offset : distinct.offset + len(distinct) + 1].tolist()
    raw = distinct.buffers()[2].to_pybytes() if distinct.buffers()[2] else b""
    words = [raw[i:j] for i, j in zip(places, places[1:])]
    if b"" in words:  # white space at a text's ends
        empty = words.index(b"")
        words.pop(empty)
        keep = at != empty
        ends = np.concatenate(([0], np.cumsum(keep)))[ends]
        at = at[keep]
        at = at - (at > empty)
    return words, at, ends


def give_back() -> None:
    """At a task's end: freed memory goes back to the system, as idle Python workers stay beside later stages."""
    pa.default_memory_pool().release_unused()
    try:
        ctypes.CDLL("libc.so.6").malloc_trim(0)
    except (OSError, AttributeError):  # another C library
        pass


def restored(kind: type, state: dict):
    """An object of plain arrays from its ``vars``, which is what is broadcast: broadcasts pickle classes by
    name, and executors have no copy of this package."""
    out = kind.__new__(kind)
    out.__dict__.update(state)
    return out


def mix64(x: np.ndarray) -> np.ndarray:
    """A bijective mixer of unsigned 64-bit integers (the finaliser of splitmix64)."""
    x = x + _GOLD
    x = (x ^ (x >> np.uint64(30))) * _MIX1
    x = (x ^ (x >> np.uint64(27))) * _MIX2
    return x ^ (x >> np.uint64(31))


class WordHash:
    """64-bit hashes of words, remembered up to a bound on the number of words."""

    def __init__(self, bound: int = 120_000):
        import xxhash

        self.of, self.known, self.bound = xxhash.xxh3_64_intdigest, {}, bound

    def __call__(self, words: list[bytes]) -> np.ndarray:
        known, of = self.known, self.of
        if len(known) > self.bound:
            known.clear()
        out = np.empty(len(words), np.uint64)
        try:
            out[:] = [known[w] for w in words]
        except KeyError:
            for w in set(words):
                if w not in known:
                    known[w] = of(w)
            out[:] = [known[w] for w in words]
        return out


def map_arrow(df: DataFrame, fn: Callable[[pa.RecordBatch], pa.RecordBatch | Iterator[pa.RecordBatch]], schema: T.StructType | str) -> DataFrame:
    """mapInArrow with a function of one batch."""

    def run(batches):
        for b in batches:
            out = fn(b)
            if isinstance(out, pa.RecordBatch):
                yield out
            else:
                yield from out
        give_back()

    return df.mapInArrow(run, schema)


def sample_rows(df: DataFrame, bound: int, key: str = "doc_id", seed: int = 17) -> list:
    """At most ``bound`` rows, those of the smallest hash of the key: the same rows on every run.

    Only for fitting classifiers on labelled rows; a top-k plan, so that each task sends ``bound`` rows at most.
    """
    return df.orderBy(F.xxhash64(F.col(key), F.lit(seed)), F.col(key)).limit(bound).collect()
