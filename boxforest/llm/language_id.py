"""Language identification by a string kernel: Nyström landmarks and one-versus-rest kernel ridge regression.

*Kernel.* The blended-spectrum presence kernel: a text is the set of its character n-grams of lengths 1
to 3 (lower-cased, white space as one space), by presence in a hash table of ``TABLE`` places; none is left
out, however rare. A text's size counts all its n-grams, and only n-grams of a landmark can be shared with
one, so the products run over these; k(x, y) is the number of shared n-grams over the root of the product of the
set sizes. *Nyström.* ``LANDMARKS`` texts of the sample, spread evenly over the languages, give the
map ``z = k(x, landmarks) K^(-1/2)``. *Ridge.* One ridge regression per language on z with targets +1
and -1. A text is scored by a sparse product, its n-grams with the landmarks' presence rows, then by one
with the folded weights.

The learning sample is bounded (``SAMPLE`` labelled rows with distinct texts, the same on every run).
"""

from __future__ import annotations

import re

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import fold, give_back, id_and_text, restored, sample_rows

LANDMARKS, SAMPLE, RIDGE = 96, 4_000, 1e-3
LEAST_SCORE = 0.3  # of a text to be kept; with four languages 0.25 is a guess
TABLE = 1 << 22  # hash table of n-grams
PIECE = 1 << 20  # characters at once
_LETTER = re.compile(r"[^\W\d_]")
_SPACE = np.uint32(32)


def grams(text: str) -> list[np.ndarray]:
    """Hashed n-grams of lengths 1 to 3, one array each; white space runs count as one space."""
    c = np.frombuffer(" ".join(text.lower().split()).encode("utf-32-le", "surrogatepass"), np.uint32)
    out = []
    acc = np.zeros(len(c), np.uint32)
    for n in range(3):
        if len(c) <= n:
            break
        acc = acc[: len(c) - n] * np.uint32(0x9E3779B1) + c[n:] + np.uint32(n + 1)
        out.append(((acc ^ (acc >> np.uint32(15))) * np.uint32(0x85EBCA6B)) >> np.uint32(10))
    return out


def gram_set(text: str | None) -> np.ndarray:
    """The distinct hashed n-grams of a text, in pieces of bounded size."""
    found = [np.zeros(0, np.uint32)]
    for at in range(0, len(text or ""), PIECE):
        found.append(np.unique(np.concatenate(grams(text[max(0, at - 2) : at + PIECE]) or found[:1])))
    return found[1] if len(found) == 2 else np.unique(np.concatenate(found))


class Kernel:
    """``feature_of``: row of ``shared`` by n-gram; ``shared[i, l]``: landmark l has the i-th n-gram of the landmarks."""

    def __init__(self, landmarks: list[np.ndarray], names: list[str]):
        own = np.unique(np.concatenate(landmarks)) if landmarks else np.zeros(0, np.uint32)
        self.feature_of = np.full(TABLE, len(own), np.int32)  # the last row is of n-grams that no landmark has
        self.feature_of[own] = np.arange(len(own))
        self.shared = np.zeros((len(own) + 1, len(landmarks)), np.float32)
        for k, g in enumerate(landmarks):
            self.shared[self.feature_of[g], k] = 1
        self.root_sizes = np.sqrt(np.maximum([len(g) for g in landmarks], 1))
        self.weights, self.names = np.zeros((0, 0)), names

    def similarity(self, sets: list[np.ndarray]) -> np.ndarray:
        """A text's row is the sum of the landmarks' rows over its n-grams: a sparse product."""
        out = np.zeros((len(sets), self.shared.shape[1]), np.float32)
        for i, g in enumerate(sets):
            at = self.feature_of[g]
            out[i] = self.shared[at[at < len(self.shared) - 1]].sum(axis=0) / np.sqrt(max(len(g), 1))
        return out / self.root_sizes

    def predict(self, texts: list[str | None]) -> tuple[list[str], np.ndarray]:
        if not self.names:
            return ["und"] * len(texts), np.zeros(len(texts))
        m = self.similarity([gram_set(t) for t in texts]) @ self.weights[:-1] + self.weights[-1]
        best = m.argmax(axis=1)
        e = np.exp(4 * (m - m.max(axis=1, keepdims=True)).astype(np.float64))
        score = 1 / e.sum(axis=1)
        has = np.array([bool(t and _LETTER.search(t)) for t in texts], bool)
        return [self.names[b] if h else "und" for b, h in zip(best, has, strict=True)], np.where(has, score, 0.0)


def fit(texts: list[str], langs: list[str]) -> Kernel:
    names = sorted(set(langs))
    if not names:
        return Kernel([], names)
    sets = [gram_set(t) for t in texts]
    y = np.array([names.index(x) for x in langs])
    size = np.array([len(g) for g in sets])
    share = -(-LANDMARKS // len(names))
    pick = np.concatenate([np.flatnonzero(y == k)[np.argsort(-size[y == k], kind="stable")][: 4 * share : 4] for k in range(len(names))])
    kernel = Kernel([sets[i] for i in pick], names)
    k_mm = kernel.similarity([sets[i] for i in pick]).astype(np.float64)
    value, vector = np.linalg.eigh((k_mm + k_mm.T) / 2)
    good = value > 1e-6 * value.max()
    root = vector[:, good] / np.sqrt(value[good])  # K^(-1/2) on what has rank
    z = kernel.similarity(sets).astype(np.float64) @ root
    z = np.concatenate((z, np.ones((len(z), 1))), axis=1)
    # every language weighs the same, however many rows it has
    w = (1 / np.bincount(y, minlength=len(names)))[y] * len(y) / len(names)
    target = np.where(y[:, None] == np.arange(len(names)), 1.0, -1.0)
    solved = np.linalg.solve(z.T @ (z * w[:, None]) + RIDGE * len(y) * np.eye(z.shape[1]), z.T @ (target * w[:, None]))
    kernel.weights = np.concatenate((root @ solved[:-1], solved[-1:])).astype(np.float32)
    return kernel


def trained(docs: DataFrame, learn_from=None, id_col: str = "doc_id", text_col: str = "text", lang_col: str = "lang") -> Kernel:
    rows = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string").alias("text"), F.col(lang_col).cast("string").alias("lang"))
    rows = rows.where("lang is not null and text is not null and length(trim(text)) > 0")
    if learn_from is not None:
        rows = rows.where(learn_from)
    one = rows.groupBy(F.xxhash64("text").alias("t")).agg(F.min("doc_id").alias("doc_id")).where("doc_id is not null").select("doc_id")
    ids = docs.sparkSession.createDataFrame(sample_rows(one, SAMPLE), "doc_id long")
    sample = rows.join(F.broadcast(ids), "doc_id").groupBy("doc_id").agg(F.min(F.struct("text", "lang")).alias("m")).select("doc_id", "m.*").orderBy("doc_id").collect()
    return fit([r.text for r in sample], [r.lang for r in sample])


def with_language(docs: DataFrame, least_score: float = LEAST_SCORE, id_col: str = "doc_id", text_col: str = "text", lang_col: str = "lang") -> DataFrame:
    """The rows of ``docs``, all columns, whose language is told with ``least_score``; ``und`` goes.

    Nothing is shuffled. If no row can be learnt from, all rows are ``und``.
    """
    shared = docs.sparkSession.sparkContext.broadcast(vars(trained(docs, None, id_col, text_col, lang_col)))

    def run(batches):
        kernel = restored(Kernel, shared.value)
        for batch in batches:
            for at in range(0, batch.num_rows, 512):
                part = batch.slice(at, 512)
                names, score = kernel.predict(part.column(text_col).to_pylist())
                yield part.filter(pa.array([n != "und" and s >= least_score for n, s in zip(names, score, strict=True)], pa.bool_()))
        give_back()

    return docs.mapInArrow(run, docs.schema)


def identify(docs: DataFrame, learn_from=None, id_col: str = "doc_id", text_col: str = "text", lang_col: str = "lang") -> DataFrame:
    """Per input row: doc_id, lang_pred, score (0 to 1).

    Learns from text and non-null language of the rows of ``learn_from`` (a Column on doc_id; all if
    None). Null texts and texts without a letter are ``und`` with score 0. Without a usable row to learn
    from, every row is ``und``. Repeated rows get equal results; other columns are not read.
    """
    base = id_and_text(docs, id_col, text_col)
    shared = docs.sparkSession.sparkContext.broadcast(vars(trained(docs, learn_from, id_col, text_col, lang_col)))

    def run(batches):
        kernel = restored(Kernel, shared.value)
        for batch in batches:
            for at in range(0, batch.num_rows, 512):
                part = batch.slice(at, 512)
                names, score = kernel.predict(part.column("text").to_pylist())
                yield pa.RecordBatch.from_arrays([part.column("doc_id"), pa.array(names, pa.string()), pa.array(score, pa.float64())], ["doc_id", "lang_pred", "score"])

    return base.mapInArrow(run, "doc_id long, lang_pred string, score double")


def held_out_identify(docs: DataFrame, modulus: int = 4, held: int = 2) -> DataFrame:
    got = identify(docs, fold("doc_id", modulus) != held)
    return got.select("doc_id", (fold("doc_id", modulus) == held).alias("held_out"), "lang_pred", "score")
