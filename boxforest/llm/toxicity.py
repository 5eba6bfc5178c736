"""Toxicity: a convolutional text classifier in numpy, with thresholds calibrated by language.

A word's embedding is the sum of the rows that it and its prefixes are hashed to; filters of widths 1, 2 and 3 run over the whole text, max pooling
over positions and one logistic layer give the score. It is trained on all labelled rows with distinct
texts: the first embedding dimension starts from the association of a bucket with the label (a z-score,
shrunk so that what was seen once or twice counts for nothing), the rest from small random values; then
Adagrad on the logistic loss, with word dropout. Up to ``LOCAL`` rows are fitted in the driver, in several
passes; of more rows tasks count the associations, go over their own rows once, and their parameters are
averaged by rows.

The language never enters a score. It only picks the threshold that ``flagged`` applies: on the fifth of all
labelled rows that is not fitted on, per language, the threshold of the best F1, if the language has enough labels of
both kinds there; 0.5 otherwise. The best threshold for all of that fifth becomes the score 0.5. In tasks the
fifth is picked by the text's hash, and thresholds lie between bins of 1/256 of the score's logit.
"""

from __future__ import annotations

import zlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import Workspace, fold, give_back, id_and_text, restored

BUCKETS, DIM, FILTERS, WIDTHS = 1 << 17, 8, 8, (1, 2, 3)
LOCAL, EPOCHS, GROUP = 8_000, 6, 32
MOST_SENT = 4_000_000  # labels that are broadcast to the texts; more of them meet the texts in a shuffle
BLOCK = 1 << 16  # parameters in a row
SHRINK = 2.0
PIECE = 60_000  # words that are convolved at once
_EDGE = b".,;:!?\"'()[]{}<>*#$%&|-_"


class Buckets:
    """Three hash buckets per word, A-Z lower-cased and without punctuation at its ends: the word, its
    first five and its first four bytes, so that inflected forms share something. Shape (words, 3); a
    word no longer than its prefix has the padding bucket there."""

    def __init__(self, bound: int = 150_000):
        self.known, self.bound = {}, bound
        self.table = np.empty((1024, 3), np.int32)

    def _learn(self, word: bytes) -> None:
        n = len(self.known)
        if n == len(self.table):
            self.table = np.concatenate((self.table, np.empty_like(self.table)))
        core = word.strip(_EDGE) or word
        self.table[n] = [zlib.crc32(core) % BUCKETS, *(zlib.crc32(b"\0" + core[:k]) % BUCKETS if len(core) > k else BUCKETS for k in (5, 4))]
        self.known[word] = n

    def __call__(self, text: str | None) -> np.ndarray:
        words = text.encode("utf-8", "surrogatepass").lower().split() if text else []
        if len(self.known) > self.bound:
            self.known.clear()
        known = self.known
        try:
            at = [known[w] for w in words]
        except KeyError:
            for w in words:
                if w not in known:
                    self._learn(w)
            at = [known[w] for w in words]
        return self.table[np.array(at, np.int64)]


class Net:
    """Parameters: emb (a last row of zeros pads), one filter bank per width and offset, output layer."""

    def __init__(self, z: np.ndarray, seed: int = 3):
        rng = np.random.default_rng(seed)
        self.emb = np.zeros((BUCKETS + 1, DIM), np.float32)
        self.emb[:-1] = rng.normal(0, 0.01, (BUCKETS, DIM))
        self.emb[:-1, 0] = z
        self.w = [rng.normal(0, 0.1, (k, DIM, FILTERS)).astype(np.float32) for k in WIDTHS]
        for w in self.w:
            w[0, 0, : FILTERS // 2] += 0.5
            w[0, 0, FILTERS // 2 :] -= 0.5
        self.bias = np.zeros(len(WIDTHS) * FILTERS, np.float32)
        self.out = np.zeros(len(WIDTHS) * FILTERS + 1, np.float32)
        self.out[:-1] = np.tile(np.repeat([0.5, -0.1], FILTERS // 2), len(WIDTHS))
        self.out[-1] = -2

    def pooled(self, docs: list[np.ndarray], go_on: list[bool] | None = None) -> tuple:
        """Pooled activations (docs, filters), the activations per bank, the padded ids, starts, ends.

        ``go_on``: texts whose last windows are left to the overlapping piece that follows.
        """
        pad = np.full((max(WIDTHS) - 1, 3), BUCKETS, np.int32)
        ids = np.concatenate([x for d in docs for x in (d if len(d) else pad[:1], pad)])
        ends = np.cumsum([max(len(d), 1) + len(pad) for d in docs])
        starts = np.concatenate(([0], ends[:-1]))
        x = self.emb[ids].sum(axis=1)
        acts, at = [], []
        for w in self.w:
            y = x @ w[0]
            for j in range(1, len(w)):
                y[:-j] += x[j:] @ w[j]
            # windows that begin in the padding hold no word of the text
            for i in range(1, len(pad) + 1):
                y[ends - i] = -np.inf
                if go_on is not None:
                    y[(ends - len(pad) - i)[go_on]] = -np.inf
            top = np.maximum.reduceat(y, starts, axis=0)
            acts.append(top)
            at.append(y)
        return np.concatenate(acts, axis=1), at, ids, starts, ends

    def scores(self, docs: list[np.ndarray]) -> np.ndarray:
        """Scores of whole texts; long ones in overlapping pieces, of which the maximum is taken."""
        pieces, owner, go_on = [], [], []
        step = PIECE - max(WIDTHS) + 1
        for i, d in enumerate(docs):
            for a in range(0, max(1, len(d) - max(WIDTHS) + 1), step):
                pieces.append(d[a : a + PIECE])
                owner.append(i)
                go_on.append(a + PIECE < len(d))
        tops, a = [], 0
        while a < len(pieces):
            b, size = a, 0
            while b < len(pieces) and (b == a or size + len(pieces[b]) <= PIECE):
                size += len(pieces[b])
                b += 1
            tops.append(self.pooled(pieces[a:b], np.array(go_on[a:b]))[0])
            a = b
        if not tops:
            return np.empty(0)
        first = np.searchsorted(np.array(owner), np.arange(len(docs)))
        top = np.maximum.reduceat(np.concatenate(tops), first, axis=0)
        return 1 / (1 + np.exp(-(np.maximum(top + self.bias, 0) @ self.out[:-1] + self.out[-1]).astype(np.float64)))

    def gradients(self, docs: list[np.ndarray], y: np.ndarray, weight: np.ndarray) -> tuple:
        """Of the mean weighted logistic loss: filters, bias, output layer, and embedding rows (keys, sums)."""
        top, ys, ids, starts, ends = self.pooled(docs)
        act = np.maximum(top + self.bias, 0)
        p = 1 / (1 + np.exp(-(act @ self.out[:-1] + self.out[-1])))
        g = ((p - y) * weight / len(docs)).astype(np.float32)
        d_act = g[:, None] * self.out[:-1] * (act > 0)
        rows, grads, g_w = [], [], []
        for k, (w, yk) in enumerate(zip(self.w, ys, strict=True)):
            d_k = d_act[:, k * FILTERS : (k + 1) * FILTERS]
            where = np.stack([s + yk[s:e].argmax(axis=0) for s, e in zip(starts, ends, strict=True)])
            d_w = np.zeros_like(w)
            for j in range(len(w)):
                at = ids[np.minimum(where + j, len(ids) - 1)]  # (docs, filters, 3)
                x = self.emb[at].sum(axis=2)
                d_w[j] = np.einsum("nf,nfd->df", d_k, x)
                d_x = (d_k[:, :, None] * w[j].T[None]).reshape(-1, DIM)
                for i in range(3):
                    rows.append(at[:, :, i].ravel())
                    grads.append(d_x)
            g_w.append(d_w)
        keys, inverse = np.unique(np.concatenate(rows), return_inverse=True)
        g_emb = np.zeros((len(keys), DIM), np.float32)
        np.add.at(g_emb, inverse, np.concatenate(grads))
        return g_w, d_act.sum(axis=0), np.concatenate((act.T @ g, [g.sum()])).astype(np.float32), keys, g_emb


def _counts(docs: list[np.ndarray], y: np.ndarray) -> np.ndarray:
    """Per bucket: the documents that have it, and the positive ones; the last column is of all documents."""
    out = np.zeros((2, BUCKETS + 1))
    for d, label in zip(docs, y, strict=True):
        u = np.unique(d)
        u = np.append(u[u < BUCKETS], BUCKETS)
        out[0, u] += 1
        out[1, u] += label
    return out


def _starts(counts: np.ndarray) -> np.ndarray:
    """Per bucket: z-score of the number of positive documents that have it, soft-thresholded and scaled."""
    (n, pos), (all_n, all_pos) = counts[:, :-1], counts[:, -1]
    rate = all_pos / all_n if all_n else 0.0
    z = (pos - n * rate) / np.sqrt(n * rate + 1)
    return (np.sign(z) * np.maximum(np.abs(z) - SHRINK, 0) / 4).clip(-3, 3).astype(np.float32)


def association(docs: list[np.ndarray], y: np.ndarray) -> np.ndarray:
    return _starts(_counts(docs, y))


class Trainer:
    """Adagrad steps on a net; ``rate``: share of positive rows, by which rows are weighed."""

    def __init__(self, net: Net, rate: float, seed=11):
        self.net, self.rng, self.sq = net, np.random.default_rng(seed), {}
        self.weights = np.array([0.5 / max(1 - rate, 1e-9), 0.5 / max(rate, 1e-9)]).clip(0.5, 4)

    def _move(self, name, value, g, rows=None):
        s = self.sq.setdefault(name, np.full(value.shape, 1e-6, np.float32))
        if rows is None:
            s += g * g
            value -= 0.05 * g / np.sqrt(s)
        else:
            s[rows] += g * g
            value[rows] -= 0.05 * g / np.sqrt(s[rows])

    def go_over(self, docs: list[np.ndarray], y: np.ndarray) -> None:
        """Once over all rows, in random order."""
        net, weight = self.net, np.where(y == 1, self.weights[1], self.weights[0])
        order = self.rng.permutation(len(docs))
        for a in range(0, len(order), GROUP):
            pick = order[a : a + GROUP]
            group = [d[self.rng.random(len(d)) > 0.1] for d in (docs[i] for i in pick)]
            g_w, g_bias, g_out, keys, g_emb = net.gradients(group, y[pick], weight[pick])
            for k, (w, g) in enumerate(zip(net.w, g_w, strict=True)):
                self._move(f"w{k}", w, g)
            self._move("out", net.out, g_out)
            self._move("bias", net.bias, g_bias)
            self._move("emb", net.emb, 0.3 * g_emb, keys)
            net.emb[BUCKETS] = 0


def fit(texts: list[str | None], labels: list[int]) -> Net:
    """Trained on whole texts; without labels of both kinds the net scores by its start values."""
    bucket = Buckets()
    docs, y = [bucket(t) for t in texts], np.array(labels, np.float64)
    net = Net(association(docs, y))
    if len(set(labels)) < 2:
        return net
    trainer = Trainer(net, y.mean())
    for _ in range(EPOCHS):
        trainer.go_over(docs, y)
    return net


def calibrated(texts: list[str | None], labels: list[int], langs: list[str | None], least: int = 20) -> tuple[Net, dict]:
    """(net, threshold by language). Every fifth row of the sample is not fitted on but used for the thresholds:
    the best single one becomes the score 0.5, and languages with enough such rows of both kinds get their own."""
    held = np.arange(len(texts)) % 5 == 4
    pick = lambda x, keep: [v for v, k in zip(x, keep, strict=True) if k]
    y = np.array(pick(labels, held))
    if min((y == 1).sum(), (y == 0).sum()) < least:  # too few to be told apart: all rows serve both
        held[:] = True
        net, y = fit(texts, labels), np.array(labels)
    else:
        net = fit(pick(texts, ~held), pick(labels, ~held))
    if len(set(labels)) < 2:
        return net, {}
    bucket = Buckets()
    docs = [bucket(t) for t in pick(texts, held)]
    net.out[-1] -= _logit(best_threshold(net.scores(docs), y))
    s, names, out = net.scores(docs), np.array(pick(langs, held), object), {}
    for lang in sorted({x for x in langs if x is not None}):
        at = names == lang
        if min(y[at].sum(), (1 - y[at]).sum()) >= least:
            out[lang] = best_threshold(s[at], y[at])
    return net, out


def _logit(p: float) -> float:
    p = min(max(p, 1e-6), 1 - 1e-6)
    return float(np.log(p / (1 - p)))


def best_threshold(scores: np.ndarray, y: np.ndarray) -> float:
    """The middle of the gap at the best F1."""
    order = np.argsort(-scores, kind="stable")
    s, hit = scores[order], np.cumsum(y[order])
    f1 = 2 * hit / (np.arange(1, len(s) + 1) + max(y.sum(), 1))
    i = int(np.argmax(f1))
    return float((s[i] + (s[i + 1] if i + 1 < len(s) else 0)) / 2)


def labelled_ids(docs: DataFrame, labels: DataFrame, target: str) -> DataFrame:
    """(t, doc_id, label): for each distinct labelled text its hash, the smallest id that has it, and its label.

    Rows without text or label are left out.
    """
    x = docs.where("text is not null").select(F.col("doc_id").cast("long").alias("doc_id"), F.xxhash64(F.col("text").cast("string")).alias("t"))
    y = labels.select(F.col("doc_id").cast("long").alias("doc_id"), F.col(target).cast("int").alias("label")).where(F.col("label").isin(0, 1))
    return y.join(x, "doc_id").groupBy("t").agg(F.min(F.struct("doc_id", "label")).alias("m")).select("t", "m.*")


def _summed(rows: DataFrame) -> dict[int, np.ndarray]:
    """Sums of the tasks' blocks of numbers; no more than one row per block comes to the driver."""

    def add(batches):
        sums: dict[int, np.ndarray] = {}
        for batch in batches:
            for block, data in zip(batch.column("block").to_pylist(), batch.column("data").to_pylist(), strict=True):
                x = np.frombuffer(data)
                sums[block] = sums[block] + x if block in sums else x
        yield pa.RecordBatch.from_arrays([pa.array(list(sums), pa.int32()), pa.array([x.tobytes() for x in sums.values()], pa.binary())], ["block", "data"])

    tasks = rows.sparkSession.sparkContext.defaultParallelism
    return {r.block: np.frombuffer(r.data) for r in rows.repartition(tasks, "block").mapInArrow(add, "block int, data binary").collect()}


def _in_blocks(x: np.ndarray):
    for i in range(0, len(x), BLOCK):
        yield pa.RecordBatch.from_arrays([pa.array([i // BLOCK], pa.int32()), pa.array([x[i : i + BLOCK].astype(np.float64).tobytes()], pa.binary())], ["block", "data"])


def _joined(blocks: dict[int, np.ndarray], size: int) -> np.ndarray:
    return np.concatenate([blocks[i] for i in range(-(-size // BLOCK))]) if blocks else np.zeros(size)


def counted(rows: DataFrame) -> np.ndarray:
    """``_counts`` of all rows (text, label), added up over tasks."""

    def run(batches):
        bucket, sums = Buckets(), np.zeros((2, BUCKETS + 1))
        for batch in batches:
            for at in range(0, batch.num_rows, 512):
                part = batch.slice(at, 512)
                sums += _counts([bucket(t.as_py()) for t in part.column("text")], part.column("label").to_numpy())
        yield from _in_blocks(sums.ravel())
        del bucket
        give_back()

    return _joined(_summed(rows.mapInArrow(run, "block int, data binary")), 2 * (BUCKETS + 1)).reshape(2, -1)


def fit_in_tasks(rows: DataFrame) -> Net:
    """Trained on all rows (text, label): a task goes once over its own ones, parameters are averaged by rows."""
    from pyspark import TaskContext

    rows = rows.coalesce(rows.sparkSession.sparkContext.defaultParallelism)
    counts = counted(rows)
    n, pos = counts[:, -1]
    start = Net(_starts(counts))
    if not 0 < pos < n:
        return start
    shared = rows.sparkSession.sparkContext.broadcast(vars(start))

    def run(batches):
        net, bucket, seen = restored(Net, {k: [x.copy() for x in v] if isinstance(v, list) else v.copy() for k, v in shared.value.items()}), Buckets(), 0
        trainer = Trainer(net, pos / n, [11, TaskContext.get().partitionId()])
        for batch in batches:
            for at in range(0, batch.num_rows, 512):
                part = batch.slice(at, 512)
                trainer.go_over([bucket(t.as_py()) for t in part.column("text")], part.column("label").to_numpy().astype(np.float64))
                seen += part.num_rows
        if seen:
            yield from _in_blocks(seen * np.concatenate([x.ravel() for x in (net.emb, *net.w, net.bias, net.out)], dtype=np.float64))
        del bucket, trainer
        give_back()

    parts = [start.emb, *start.w, start.bias, start.out]
    flat, at = _joined(_summed(rows.mapInArrow(run, "block int, data binary")), sum(x.size for x in parts)) / n, 0
    for x in parts:
        x[...] = flat[at : at + x.size].reshape(x.shape)
        at += x.size
    return start


BINS = 256  # to one of the logit


def best_cut(bins: np.ndarray, n: np.ndarray, pos: np.ndarray) -> float:
    """Like ``best_threshold``, of counts by bin of the logit; a logit."""
    order = np.argsort(-bins, kind="stable")
    b, hit, m = bins[order], np.cumsum(pos[order]), np.cumsum(n[order])
    i = int(np.argmax(2 * hit / (m + max(pos.sum(), 1))))
    return float((b[i] + (b[i + 1] + 1 if i + 1 < len(b) else b[i])) / 2 / BINS)


def calibrated_in_tasks(rows: DataFrame, least: int = 20) -> tuple[Net, dict]:
    """``calibrated`` on all rows (t, text, label, lang), none of which comes to the driver."""
    held = F.pmod("t", F.lit(5)) == 4
    net = fit_in_tasks(rows.where(~held))
    shared = rows.sparkSession.sparkContext.broadcast(vars(net))

    def run(batches):
        net, bucket = restored(Net, shared.value), Buckets()
        for batch in batches:
            for at in range(0, batch.num_rows, 512):
                part = batch.slice(at, 512)
                s = net.scores([bucket(t.as_py()) for t in part.column("text")]).clip(1e-9, 1 - 1e-9)
                bins = np.floor(np.log(s / (1 - s)) * BINS).astype(np.int32)
                yield pa.RecordBatch.from_arrays([part.column("lang"), pa.array(bins), part.column("label")], ["lang", "bin", "label"])
        del bucket
        give_back()

    got = rows.where(held).select("text", "lang", "label").mapInArrow(run, "lang string, bin int, label int").groupBy("lang", "bin").agg(F.count("*").alias("n"), F.sum("label").alias("pos")).toPandas()
    every = got.groupby("bin")[["n", "pos"]].sum().reset_index()
    if min(every.pos.sum(), (every.n - every.pos).sum()) < 1:
        return net, {}
    cut = best_cut(*(every[c].to_numpy() for c in ("bin", "n", "pos")))
    net.out[-1] -= cut
    out = {}
    for lang, x in got.groupby("lang"):
        if min(x.pos.sum(), (x.n - x.pos).sum()) >= least:
            out[lang] = float(1 / (1 + np.exp(cut - best_cut(*(x[c].to_numpy() for c in ("bin", "n", "pos"))))))
    return net, out


def trained(docs: DataFrame, labels: DataFrame, learn_from=None, id_col: str = "doc_id", text_col: str = "text", lang_col: str = "lang") -> tuple[Net, dict]:
    """The net and the thresholds by language, from all labelled rows."""
    lang = F.col(lang_col).cast("string") if lang_col in docs.columns else F.lit(None).cast("string")
    x = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string").alias("text"), lang.alias("lang"))
    work = Workspace(docs.sparkSession, "labelled")
    ids = work.write(labelled_ids(x, labels if learn_from is None else labels.where(learn_from), "toxic"), "ids")
    n, x = ids.count(), x.where("text is not null").withColumn("t", F.xxhash64("text"))
    if n > MOST_SENT:
        return calibrated_in_tasks(work.write(x.join(ids, ["doc_id", "t"]), "rows"))
    rows = x.join(F.broadcast(ids), ["doc_id", "t"])
    if n > LOCAL:
        return calibrated_in_tasks(rows)
    rows = rows.groupBy("doc_id", "label", "t").agg(F.min(F.struct("text", "lang")).alias("m")).select("doc_id", "label", "m.*").orderBy("doc_id", "label", "text").collect()  # a row may repeat
    return calibrated([r.text for r in rows], [r.label for r in rows], [r.lang for r in rows])


def without_toxic(docs: DataFrame, labels: DataFrame, id_col: str = "doc_id", text_col: str = "text", lang_col: str = "lang") -> DataFrame:
    """The rows of ``docs``, all columns, that are not flagged; nothing is shuffled."""
    net, limits = trained(docs, labels, None, id_col, text_col, lang_col)
    shared = docs.sparkSession.sparkContext.broadcast((vars(net), limits))

    def run(batches):
        (state, limits), bucket = shared.value, Buckets()
        net = restored(Net, state)
        for batch in batches:
            for at in range(0, batch.num_rows, 512):
                part = batch.slice(at, 512)
                s = net.scores([bucket(t.as_py()) for t in part.column(text_col).cast(pa.string())])
                langs = part.column(lang_col).to_pylist() if lang_col in part.schema.names else [None] * len(s)
                yield part.filter(pa.array([x < limits.get(k, 0.5) for x, k in zip(s, langs, strict=True)], pa.bool_()))
        del bucket
        give_back()

    return docs.mapInArrow(run, docs.schema)


def score(docs: DataFrame, labels: DataFrame, learn_from=None, id_col: str = "doc_id", text_col: str = "text", lang_col: str = "lang") -> DataFrame:
    """Per input row: doc_id, score (0 to 1), predicted (score >= 0.5), threshold, flagged.

    ``labels``: doc_id and toxic (0/1; anything else is left out). ``learn_from``: condition on doc_id of
    the rows whose labels may be used. Null, empty and blank texts get the score of no word. Repeated
    rows get equal values. Without usable labels the score is that of an untrained net. Extra columns are
    not read; a missing language column means that every threshold is 0.5.
    """
    net, limits = trained(docs, labels, learn_from, id_col, text_col, lang_col)
    sc = docs.sparkSession.sparkContext
    shared = sc.broadcast(vars(net))

    def run(batches):
        net, bucket = restored(Net, shared.value), Buckets()
        for batch in batches:
            for at in range(0, batch.num_rows, 512):
                part = batch.slice(at, 512)
                s = net.scores([bucket(t.as_py()) for t in part.column("text")])
                yield pa.RecordBatch.from_arrays([part.column("doc_id"), part.column("lang"), pa.array(s, pa.float64())], ["doc_id", "lang", "score"])

    lang = F.col(lang_col).cast("string") if lang_col in docs.columns else F.lit(None).cast("string")
    base = id_and_text(docs, id_col, text_col) if lang_col not in docs.columns else docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string").alias("text"), lang.alias("lang"))
    if lang_col not in docs.columns:
        base = base.withColumn("lang", lang)
    limit = F.lit(0.5)
    for k, v in sorted(limits.items()):
        limit = F.when(F.col("lang") == k, v).otherwise(limit)
    got = base.mapInArrow(run, "doc_id long, lang string, score double")
    return got.select("doc_id", "score", (F.col("score") >= 0.5).cast("int").alias("predicted"), limit.alias("threshold"), (F.col("score") >= limit).alias("flagged"))


def held_out_score(docs: DataFrame, labels: DataFrame, modulus: int = 5, held: int = 0) -> DataFrame:
    """``score`` learnt from labels of the rows whose fold is not ``held``; adds held_out."""
    got = score(docs, labels, fold("doc_id", modulus) != held)
    return got.select("doc_id", (fold("doc_id", modulus) == held).alias("held_out"), "score", "predicted", "threshold", "flagged")
