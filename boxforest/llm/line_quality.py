"""Quality rules with a linear-chain conditional random field over lines.

Every ``\\n``-separated line that holds a word gets a feature vector; Viterbi decoding marks it content
or boilerplate, and the share of word characters in content lines decides whether a text is kept.

The field is trained here by gradient ascent on the exact log-likelihood (forward-backward), on all labelled
documents with distinct texts. Labels are of documents, lines get theirs in two rounds.
First, in a document of quality 1 the lines that repeat (in ``REPEATED`` documents, or one of ``SHARE``, or after
their first place in the document) are boilerplate and the others content, unless none is left
(a copy of another document repeats whole); a document of quality 0 is all boilerplate. Then the field so trained decodes the documents of quality 0: the lines that it takes for
content count as such in the second round, unless that leaves under half of the document's characters as
boilerplate. So both labels, and changes between them, occur inside documents. That a line is one of those
that repeat is also a feature (a table of at most ``SHARE`` times the lines of a document).

Up to ``LOCAL`` documents are fitted in the driver. Of more, tasks count the lines and go over all of them, ``CHUNK`` at a
time: both rounds on the first chunk, then a few small steps of both on each that follows; the tasks' weights are
averaged by documents.

The share that a text needs is then set so low that no more than ``LOST`` of all labelled documents of
quality 1 fall below it, and never above one half. Without labels of both kinds everything is content.

Beside the field stand fixed rules on whole texts: repeated lines, symbols, and words inside repeated
five-word windows (exact: equal hashes are confirmed on the words).
"""

from __future__ import annotations

import hashlib
from collections import Counter

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import WHITE, WORD_RE, WordHash, Workspace, give_back, id_and_text, map_arrow, mix64, restored
from .toxicity import MOST_SENT, labelled_ids

LOCAL, STEPS, RATE, LOST, REPEATED, SHARE = 8_000, 80, 0.3, 0.005, 3, 1_000
CHUNK, LATER = 2_000, 8  # later chunks get so many times fewer steps, of a tenth of the size
SYMBOLS = b"#*$%&|<>"
WINDOW = 5
N_FEATURES = 13


def _digest(line: bytes) -> bytes:
    return hashlib.blake2b(line.strip(WHITE), digest_size=8).digest()


def repeated_words(hashes: np.ndarray, words: list[bytes]) -> int:
    """How many words lie in a window of five words that occurs twice or more in the text."""
    n = len(hashes) - WINDOW + 1
    if n < 2:
        return 0
    acc = np.zeros(n, np.uint64)
    with np.errstate(over="ignore"):
        for i in range(WINDOW):
            acc = mix64(acc ^ hashes[i : i + n])
    order = np.argsort(acc, kind="stable")
    same = np.flatnonzero(acc[order[1:]] == acc[order[:-1]])
    if not len(same):
        return 0
    covered = np.zeros(len(hashes) + 1, np.int64)
    for x, y in zip(order[same].tolist(), order[same + 1].tolist(), strict=True):
        if words[x : x + WINDOW] == words[y : y + WINDOW]:
            covered[x] = covered[y] = 1
    starts = np.flatnonzero(covered)
    delta = np.zeros(len(hashes) + 1, np.int64)
    np.add.at(delta, starts, 1)
    np.add.at(delta, starts + WINDOW, -1)
    return int((np.cumsum(delta)[:-1] > 0).sum())


def base_rules(text: str | None, hasher: WordHash) -> tuple[int, int, int, int, int, list[bytes]]:
    """n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, and the lines with a word."""
    if not text:
        return 0, 0, 0, 0, 0, []
    raw = text.encode("utf-8", "surrogatepass")
    words = raw.split()
    lines = [x for x in raw.split(b"\n") if x and not x.isspace()] if words else []
    blanks = len(raw) - len(raw.translate(None, WHITE))
    symbols = len(raw) - len(raw.translate(None, SYMBOLS))
    return len(words), len(text) - blanks, symbols, len(lines) - len(set(lines)), repeated_words(hasher(words), words), lines


def lines_of(text: str | None) -> list[bytes]:
    """The lines that hold a word."""
    return [x for x in text.encode("utf-8", "surrogatepass").split(b"\n") if x and not x.isspace()] if text else []


def line_features(lines: list[bytes], repeated: frozenset[bytes] = frozenset()) -> np.ndarray:
    """(lines, N_FEATURES): bounded shares and indicators, the first constant. ``repeated``: digests of the
    lines that repeat in the learning sample."""
    out = np.zeros((len(lines), N_FEATURES), np.float32)
    seen: set[bytes] = set()
    for i, line in enumerate(lines):
        words = line.split()
        n, k = len(line), len(words)
        upper = sum(w.isupper() for w in words) / k
        distinct = len(set(words)) / k
        last = words[-1][-1:]
        out[i] = (
            1, min(k, 40) / 40, k < 4, upper,
            (n - len(line.translate(None, SYMBOLS))) / n, 1 - distinct if k > 3 else 0,
            line in seen, last in (b".", b"!", b"?", b":"), line.count(b"!") / k,
            (n - len(line.translate(None, b"0123456789"))) / n, b" | " in line or b"://" in line, min(sum(map(len, words)) / k, 20) / 20,
            bool(repeated) and _digest(line) in repeated,
        )
        seen.add(line)
    return out


class Field:
    """Weights of the two labels (0 boilerplate, 1 content) and of the four transitions."""

    def __init__(self):
        self.w = np.zeros((N_FEATURES, 2))
        self.w[0] = (0, 1)
        self.t = np.array([[0.5, 0.0], [0.0, 0.5]])
        self.least_share, self.repeated = 0.5, frozenset()

    def viterbi(self, feats: list[np.ndarray]) -> list[np.ndarray]:
        """Best label sequence of each text; all texts advance together, the longest first."""
        order = sorted(range(len(feats)), key=lambda i: -len(feats[i]))
        lengths = np.array([len(feats[i]) for i in order])
        if not len(order) or lengths[0] == 0:
            return [np.zeros(0, np.int8) for _ in feats]
        emit = np.concatenate([feats[i] for i in order]) @ self.w
        at = np.concatenate(([0], np.cumsum(lengths)))[:-1]
        alive = int((lengths > 0).sum())
        best = emit[at[:alive]]
        back = np.zeros((len(emit), 2), np.int8)
        for t in range(1, lengths[0]):
            k = int(np.searchsorted(-lengths, -t, side="left"))  # those with more than t lines
            from0, from1 = best[:k, :1] + self.t[0], best[:k, 1:] + self.t[1]
            back[at[:k] + t] = from1 >= from0  # ties: content
            best[:k] = np.maximum(from0, from1) + emit[at[:k] + t]
        label = np.zeros(len(emit), np.int8)
        cur = (best[:, 1] >= best[:, 0]).astype(np.int8)
        label[at[:alive] + lengths[:alive] - 1] = cur
        for t in range(lengths[0] - 1, 0, -1):
            k = int(np.searchsorted(-lengths, -t, side="left"))
            label[at[:k] + t - 1] = back[at[:k] + t, label[at[:k] + t]]
        out: list = [None] * len(feats)
        for j, i in enumerate(order):
            out[i] = label[at[j] : at[j] + lengths[j]]
        return out

    def gradient(self, feats: list[np.ndarray], marks: list[np.ndarray]) -> tuple[np.ndarray, np.ndarray]:
        """Of the mean log-likelihood per line of the label sequences ``marks``; scaled forward-backward."""
        order = np.argsort([-len(f) for f in feats], kind="stable")
        lengths = np.array([len(feats[i]) for i in order])
        x = np.concatenate([feats[i] for i in order])
        label = np.concatenate([marks[i] for i in order])
        emit = np.exp(x @ self.w - (x @ self.w).max(axis=1, keepdims=True))
        m = np.exp(self.t)
        at = np.concatenate(([0], np.cumsum(lengths)))[:-1]
        alpha, beta = np.zeros((len(x), 2)), np.ones((len(x), 2))
        alpha[at] = emit[at]
        alpha[at] /= alpha[at].sum(axis=1, keepdims=True)
        ks = [int(np.searchsorted(-lengths, -t, side="left")) for t in range(lengths[0])]
        for t in range(1, lengths[0]):
            i = at[: ks[t]] + t
            alpha[i] = (alpha[i - 1] @ m) * emit[i]
            alpha[i] /= alpha[i].sum(axis=1, keepdims=True)
        pair = np.zeros((2, 2))
        for t in range(lengths[0] - 1, 0, -1):
            i = at[: ks[t]] + t
            down = emit[i] * beta[i]
            p = alpha[i - 1][:, :, None] * m * down[:, None, :]
            pair += (p / p.sum(axis=(1, 2), keepdims=True)).sum(axis=0)
            beta[i - 1] = down @ m.T
            beta[i - 1] /= beta[i - 1].sum(axis=1, keepdims=True)
        g = alpha * beta
        g /= g.sum(axis=1, keepdims=True)
        one, inside = np.eye(2)[label], np.ones(len(x), bool)
        inside[at] = False  # lines with one before them in their text
        moves = np.bincount(2 * label[:-1][inside[1:]] + label[1:][inside[1:]], minlength=4).reshape(2, 2)
        return x.T @ (one - g) / len(x), (moves - pair) / len(x)

    def learn(self, feats: list[np.ndarray], marks: list[np.ndarray], steps: int = STEPS, rate: float = RATE) -> None:
        """Gradient ascent with steps scaled by running moments of the gradient, and a decaying rate."""
        params = self.w, self.t
        mean, square = [np.zeros_like(x) for x in params], [np.zeros_like(x) for x in params]
        for n in range(1, steps + 1):
            for x, g, m, v in zip(params, self.gradient(feats, marks), mean, square, strict=True):
                g = g - 1e-5 * x
                m += 0.1 * (g - m)
                v += 0.01 * (g * g - v)
                x += rate * (1 - 0.9 * n / steps) * m / (1 - 0.9**n) / (np.sqrt(v / (1 - 0.99**n)) + 1e-8)


def _characters(lines: list[bytes]) -> np.ndarray:
    return np.array([len(x.translate(None, WHITE).decode("utf-8", "surrogatepass")) for x in lines])


def content_share(labels: np.ndarray, lines: list[bytes]) -> float:
    """Share of word characters that lie in content lines (1 for a text without words)."""
    n = _characters(lines)
    return float(n[labels == 1].sum() / n.sum()) if len(n) else 1.0


def least_count(n: int) -> int:
    """Documents of ``n`` that a line must be in to count as one that repeats."""
    return max(REPEATED, -(-n // SHARE))


def two_rounds(field: Field, lines: list[list[bytes]], y: np.ndarray, steps: int = STEPS, rate: float = RATE) -> list[np.ndarray]:
    """Trains on documents of which all have lines; gives their features."""
    keys = [[_digest(x) for x in doc] for doc in lines]
    feats = [line_features(x, field.repeated) for x in lines]
    marks = []
    for own, q in zip(keys, y, strict=True):
        got = np.array([k not in field.repeated and k not in own[:i] for i, k in enumerate(own)], np.int64) * int(q)
        marks.append(np.ones_like(got) if q and not got.any() else got)
    field.learn(feats, marks, steps, rate)
    for i, got in enumerate(field.viterbi(feats)):
        if y[i] == 0 and content_share(got, lines[i]) <= 0.5:
            marks[i] = got.astype(np.int64)
    field.learn(feats, marks, 2 * steps, rate)
    return feats


def fit(texts: list[str], quality: list[int]) -> Field:
    field = Field()
    lines = [lines_of(t) for t in texts]
    use = [i for i, x in enumerate(lines) if x]
    lines, y = [lines[i] for i in use], np.array([quality[i] for i in use])
    if len(set(y.tolist())) < 2:
        field.least_share = 0.0
        return field
    found = Counter(k for doc in lines for k in {_digest(x) for x in doc})
    field.repeated = frozenset(k for k, n in found.items() if n >= least_count(len(lines)))
    feats = two_rounds(field, lines, y)
    shares = np.array([content_share(a, b) for a, b in zip(field.viterbi(feats), lines, strict=True)])
    field.least_share = min(0.5, float(np.quantile(shares[y == 1], LOST, method="lower")))
    return field


def repeated_lines(rows: DataFrame, n: int) -> frozenset[bytes]:
    """Digests of the lines that repeat in all of the ``n`` documents ``rows``."""

    def run(batches):
        for batch in batches:
            found = Counter(k for t in batch.column("text") for k in {_digest(x) for x in lines_of(t.as_py())})
            yield pa.RecordBatch.from_arrays([pa.array(list(found), pa.binary()), pa.array(list(found.values()), pa.int64())], ["digest", "n"])

    found = rows.select("text").mapInArrow(run, "digest binary, n long").groupBy("digest").agg(F.sum("n").alias("n"))
    return frozenset(bytes(r.digest) for r in found.where(F.col("n") >= least_count(n)).select("digest").collect())


def fit_in_tasks(rows: DataFrame, n: int) -> Field:
    """Trained on all rows (text, label); ``least_share`` is left to be set."""
    field, sc = Field(), rows.sparkSession.sparkContext
    field.repeated = repeated_lines(rows, n)
    shared = sc.broadcast(vars(field))

    def run(batches):
        mine, held, seen = restored(Field, {k: v.copy() if isinstance(v, np.ndarray) else v for k, v in shared.value.items()}), [], 0

        def go_over():
            y = np.array([q for _, q in held])
            two_rounds(mine, [x for x, _ in held], y, STEPS // (LATER if seen else 1), RATE / (10 if seen else 1))
            return len(y)

        for batch in batches:
            for t, q in zip(batch.column("text"), batch.column("label").to_pylist(), strict=True):
                if lines := lines_of(t.as_py()):
                    held.append((lines, q))
                if len(held) == CHUNK:
                    seen += go_over()
                    held.clear()
        if held:
            seen += go_over()
        if seen:
            yield pa.RecordBatch.from_arrays([pa.array([seen], pa.int64()), pa.array([np.concatenate((mine.w.ravel(), mine.t.ravel())).tolist()], pa.list_(pa.float64()))], ["n", "flat"])
        held.clear()
        give_back()

    parts = rows.select("text", "label").coalesce(sc.defaultParallelism).mapInArrow(run, "n long, flat array<double>")
    place = parts.select("n", F.posexplode("flat").alias("at", "x")).groupBy("at").agg((F.sum(F.col("x") * F.col("n")) / F.sum("n")).alias("x")).orderBy("at").collect()
    if place:
        flat = np.array([r.x for r in place])
        field.w, field.t = flat[:-4].reshape(field.w.shape), flat[-4:].reshape(2, 2)
    return field


def mark(docs: DataFrame, labels: DataFrame | None = None, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Per input row: doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, base_failed,
    kept, content_share, n_content_lines.

    ``labels``: doc_id and quality (0/1; anything else is left out). Null, empty and blank texts have no
    words and fail the base rules (fewer than ten words). Repeated rows get equal results. Without usable
    labels, or with none, every line is content. Other columns are not read.
    """
    x = id_and_text(docs, id_col, text_col).withColumn("t", F.xxhash64("text"))
    work = Workspace(docs.sparkSession, "quality")
    ids, n, worded = None, 0, F.col("text").rlike(WORD_RE)
    if labels is not None:
        ids = work.write(labelled_ids(x.where(worded), labels, "quality"), "ids")
        n, kinds = ids.agg(F.count("*"), F.countDistinct("label")).first()
        rows = x.where(worded).join(F.broadcast(ids) if n <= MOST_SENT else ids, ["doc_id", "t"])
    in_tasks = n > LOCAL and kinds == 2
    if in_tasks:
        field = fit_in_tasks(rows if n <= MOST_SENT else work.write(rows, "rows"), n)
    else:
        some = rows.select("doc_id", "label", "text").distinct().orderBy("doc_id", "label", "text").collect() if n and kinds == 2 else []
        field = fit([r.text for r in some], [r.label for r in some])
    shared = docs.sparkSession.sparkContext.broadcast(vars(field))
    hasher = WordHash()
    names = ["doc_id", "t", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "content_share", "n_content_lines"]

    def run(batch):
        field = restored(Field, shared.value)
        for at in range(0, batch.num_rows, 512):
            part = batch.slice(at, 512)
            rules = [base_rules(t.as_py(), hasher) for t in part.column("text")]
            marks = field.viterbi([line_features(r[5], field.repeated) for r in rules])
            share = [content_share(m, r[5]) for m, r in zip(marks, rules, strict=True)]
            failed = [r[0] < 10 or 100 * r[4] > 20 * r[0] for r in rules]
            cols = [pa.array([r[i] for r in rules], pa.int64()) for i in range(5)]
            yield pa.RecordBatch.from_arrays([part.column("doc_id"), part.column("t"), *cols, pa.array(failed), pa.array(share, pa.float64()), pa.array([int(m.sum()) for m in marks], pa.int64())], names)

    schema = "doc_id long, t long, n_words long, word_chars long, n_symbols long, n_dup_lines long, n_repeat_words long, base_failed boolean, content_share double, n_content_lines long"
    got, least = map_arrow(x, run, schema), field.least_share
    if in_tasks:
        got = work.write(got, "marks")
        good = got.join(ids.where("label = 1").select("doc_id", "t"), ["doc_id", "t"], "left_semi").select("content_share")
        least = min(0.5, good.orderBy("content_share").limit(int(LOST * (good.count() - 1)) + 1).agg(F.max("content_share")).first()[0])
    kept = ~F.col("base_failed") & (F.col("content_share") >= F.lit(float(least)))
    return got.select("doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", kept.alias("kept"), "content_share", "n_content_lines")
