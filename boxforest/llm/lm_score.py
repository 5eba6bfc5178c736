"""Language-model scoring with a log-bilinear model trained by noise-contrastive estimation in numpy.

*Model.* The predicted vector of a position is ``r[h1] C1 + r[h2] C2`` for the two tokens before it. Every
word with at least ``least_count`` occurrences has its own context vector ``r`` and is a leaf of a tree, in
order of rank: the ``DIRECT`` most frequent are children of the root, the others are below inner nodes of at
most ``BRANCH`` children, with as many levels as that takes. The probability of a word is the product, over
its levels, of a softmax of the log-bilinear scores (product of the predicted vector with ``q``, plus a
bias) among the siblings. So all token log-probabilities are exactly normalised, and the positions of one
parent share one matrix product. The vocabulary grows with the counts, up to ``LARGEST`` words, which bounds
what is broadcast (about 130 bytes a word). Rarer words share one symbol whose probability is divided among
them in proportion to their corpus counts plus one (one share for all unseen words).

*Training.* Word counts cover the whole training corpus. Then every training document is visited once:
in each of ``ROUNDS`` rounds the tasks run NCE on their part of the corpus, with shared noise at the first
level and noise siblings below, starting from the same parameters, and the parameters are averaged, weighted
by tokens (parameter blocks are summed in a stream, so the number of tasks does not bound anything). A task's
noise and order come from its partition number, and sums of floats are rounded as tasks arrive, so the
parameters depend on how the input is split, and reruns agree but for rounding.

*Scoring.* Tasks get the ``HEAD`` most frequent words with counts, or the model's words if these are more. A document's other
words are joined with the table of counts, so the corpus may have any number of words.
"""

from __future__ import annotations

from collections import Counter

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import Workspace, blocks, fold, id_and_text, split_words

DIM, NOISE, BATCH, ROUNDS = 15, 48, 4096, 2
DIRECT, BRANCH, SIBLINGS = 64, 256, 2  # SIBLINGS: noise siblings of a token at each lower level
LARGEST, HEAD = 1 << 19, 1 << 17
BLOCK = 1 << 16
END, UNK = 0, 1  # ids of the model; words follow by rank
END_KEY = b"\n"  # holds white space, so no word is like it


def least_count(n: int) -> int:
    """Occurrences from which a word of a corpus of ``n`` tokens has vectors; both this and the vocabulary grow."""
    return max(5, round(n**0.5 / 200))


def word_counts(docs: DataFrame) -> DataFrame:
    """(token binary, c long) over whole texts; the end of each document counts as a token."""

    def run(batches):
        counts: Counter = Counter()

        def out():
            return pa.RecordBatch.from_arrays([pa.array(list(counts), pa.binary()), pa.array(list(counts.values()), pa.int64())], ["token", "c"])

        for batch in batches:
            texts = batch.column("text")
            for here in blocks(texts, 4 << 20):
                words, at, ends = split_words(texts[here], lower=True)
                counts.update(dict(zip(words, np.bincount(at, minlength=len(words)).tolist(), strict=True)))
                counts[END_KEY] += len(ends)
                if len(counts) > 300_000:
                    yield out()
                    counts.clear()
        if counts:
            yield out()

    return docs.select("text").mapInArrow(run, "token binary, c long").groupBy("token").agg(F.sum("c").alias("c"))


class Tree:
    """Leaves 0 to vocab - 1. The ``direct`` first are nodes of level 0 themselves; the others follow below
    further nodes of level 0, and the nodes of a lower level are numbered in order of their leaves."""

    def __init__(self, vocab: int, direct: int = DIRECT, branch: int = BRANCH):
        self.direct = min(direct, vocab)
        tail = vocab - self.direct
        self.levels = 1
        while branch**self.levels < tail:
            self.levels += 1
        self.branch = 2
        while self.branch**self.levels < tail:
            self.branch += 1
        self.width = [self.branch ** (self.levels - 1 - k) for k in range(self.levels)]  # leaves below a node
        self.nodes = [-(-tail // w) + (self.direct if k == 0 else 0) for k, w in enumerate(self.width)]

    def first(self, ids: np.ndarray) -> np.ndarray:
        """The nodes of level 0 above leaves."""
        return np.where(ids < self.direct, ids, self.direct + (ids - self.direct) // self.width[0])

    def masses(self, p: np.ndarray) -> list[np.ndarray]:
        tail = p[self.direct :]
        sums = [np.add.reduceat(tail, np.arange(0, len(tail), w)) if len(tail) else tail for w in self.width]
        return [np.concatenate((p[: self.direct], sums[0])), *sums[1:]]

    def conditional(self, p: np.ndarray) -> list[np.ndarray]:
        """Probability of a node among its siblings, by level."""
        first, *lower = self.masses(p)
        out = [first / first.sum()]
        for m in lower:
            out.append(m / np.repeat(np.add.reduceat(m, np.arange(0, len(m), self.branch)), self.branch)[: len(m)])
        return out


class Noise:
    """Noise for NCE: of the first level by probability, of the lower ones from a table of siblings per parent."""

    def __init__(self, tree: Tree, p: np.ndarray):
        flat = tree.masses(p)[0] ** 0.75
        self.first, self.lower = flat / flat.sum(), []
        for m in tree.masses(p)[1:]:
            m, at = m**0.75, np.arange(0, len(m), tree.branch)
            share = m / np.repeat(np.add.reduceat(m, at), tree.branch)[: len(m)]
            slots = np.maximum(1, np.round(share * 8 * tree.branch)).astype(np.int64)
            sizes = np.add.reduceat(slots, at)
            begin = np.concatenate(([0], np.cumsum(sizes)))[:-1]
            log_kp = np.log(SIBLINGS * slots / np.repeat(sizes, tree.branch)[: len(m)]).astype(np.float32)
            self.lower.append((np.repeat(np.arange(len(m), dtype=np.int32), slots), begin, sizes, log_kp))

    def siblings(self, k: int, parent: np.ndarray, rng) -> np.ndarray:
        """``SIBLINGS`` noise nodes of level k below each parent."""
        table, begin, sizes, _ = self.lower[k - 1]
        parent = np.tile(parent, SIBLINGS)
        return table[begin[parent] + (rng.random(len(parent), np.float32) * sizes[parent]).astype(np.int64)]


def _sums(at: np.ndarray, g: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Sums of the rows of ``g`` by key: (keys, sums), as differences of running sums."""
    o = np.argsort(at)
    at = at[o]
    last = np.flatnonzero(np.concatenate((at[1:] != at[:-1], [True])[: 2 if len(at) else 1]))
    run = np.cumsum(g.take(o, axis=0), axis=0).take(last, axis=0)
    run[1:] -= run[:-1].copy()
    return at[last], run


def _sigmoid(x: np.ndarray) -> np.ndarray:
    return 1 / (1 + np.exp(-x))


class Model:
    """Parameters in one float32 vector; views by name. The last column of a ``q`` is the bias."""

    def __init__(self, vocab: int, dim: int, flat: np.ndarray | None = None, log_p: np.ndarray | None = None, seed: int = 5, direct: int = DIRECT, branch: int = BRANCH):
        self.tree = Tree(vocab, direct, branch)
        sizes = [("r", (vocab, dim)), ("c1", (dim, dim)), ("c2", (dim, dim)), *((f"q{k}", (n, dim + 1)) for k, n in enumerate(self.tree.nodes))]
        self.vocab, self.dim = vocab, dim
        total = sum(int(np.prod(s)) for _, s in sizes)
        self.flat = np.zeros(total, np.float32) if flat is None else np.array(flat, np.float32)
        at = 0
        for name, shape in sizes:
            n = int(np.prod(shape))
            setattr(self, name, self.flat[at : at + n].reshape(shape))
            at += n
        self.q = [getattr(self, f"q{k}") for k in range(self.tree.levels)]
        if flat is None:
            rng = np.random.default_rng(seed)
            self.r[:] = rng.normal(0, 0.1, self.r.shape)
            self.c1[:], self.c2[:] = np.eye(dim), 0.5 * np.eye(dim)
            for k, p in enumerate(self.tree.conditional(np.exp(log_p))):
                self.q[k][:] = rng.normal(0, 0.1, self.q[k].shape)
                self.q[k][:, -1] = np.log(p)

    def gradients(self, ids: np.ndarray, h1: np.ndarray, h2: np.ndarray, noise: Noise, first: np.ndarray, lower: list[np.ndarray]) -> dict:
        """Ascent directions of the mean NCE objective by parameter: (rows, sums) or a whole array.

        ``first``: noise nodes of level 0, for all positions; ``lower[k - 1]``: noise siblings of level k for
        the positions whose word is below an inner node.
        """
        tree, n = self.tree, len(ids)
        r1, r2 = self.r.take(h1, axis=0), self.r.take(h2, axis=0)
        pred = np.ones((n, self.dim + 1), np.float32)
        pred[:, :-1] = r1 @ self.c1 + r2 @ self.c2
        found = {}
        mine, q = tree.first(ids), self.q[0]
        offset = np.log(NOISE * noise.first).astype(np.float32)
        qw, qn = q.take(mine, axis=0), q[first]
        gp = _sigmoid(offset[mine] - np.einsum("ij,ij->i", pred, qw))[:, None] / n
        gn = -_sigmoid(pred @ qn.T - offset[first]) / n
        d_pred = gn @ qn + gp * qw
        found["q0"] = _sums(np.concatenate((mine, first)), np.concatenate((gp * pred, gn.T @ pred)))
        if tree.levels > 1:
            at = np.flatnonzero(ids >= tree.direct)
            tail, below = ids[at] - tree.direct, pred.take(at, axis=0)
            d_below = np.zeros_like(below)
            for k in range(1, tree.levels):
                q, log_kp, mine, other = self.q[k], noise.lower[k - 1][3], tail // tree.width[k], lower[k - 1]
                qw, qo = q.take(mine, axis=0), q.take(other, axis=0).reshape(SIBLINGS, len(at), self.dim + 1)
                gp = _sigmoid(log_kp[mine] - np.einsum("ij,ij->i", below, qw))[:, None] / n
                gn = -_sigmoid(np.einsum("ij,kij->ki", below, qo) - log_kp[other].reshape(SIBLINGS, len(at)))[:, :, None] / n
                d_below += gp * qw + (gn * qo).sum(axis=0)
                found[f"q{k}"] = _sums(np.concatenate((mine, other)), np.concatenate((gp * below, (gn * below).reshape(-1, below.shape[1]))))
            d_pred[at] += d_below
        d_pred = d_pred[:, :-1]
        found["r"] = _sums(np.concatenate((h1, h2)), np.concatenate((d_pred @ self.c1.T, d_pred @ self.c2.T)))
        return found | {"c1": r1.T @ d_pred, "c2": r2.T @ d_pred}

    def train(self, ids: np.ndarray, h1: np.ndarray, h2: np.ndarray, noise: Noise, state: Model, rng, rate: float = 0.1) -> None:
        """One NCE step with Adagrad at all levels; ``state`` holds squared gradients."""
        tail = ids[ids >= self.tree.direct] - self.tree.direct
        lower = [noise.siblings(k, tail // self.tree.width[k - 1], rng) for k in range(1, self.tree.levels)]
        first = rng.choice(len(noise.first), NOISE, p=noise.first)
        for name, g in self.gradients(ids, h1, h2, noise, first, lower).items():
            value, sq = getattr(self, name), getattr(state, name)
            if isinstance(g, tuple):
                keys, g = g
                if len(keys):
                    s = sq.take(keys, axis=0) + g * g
                    sq[keys] = s
                    value[keys] = value.take(keys, axis=0) + rate * g / (np.sqrt(s) + 1e-7)
            else:
                sq += g * g
                value += 0.3 * rate * g / (np.sqrt(sq) + 1e-7)

    def scorer(self) -> Scorer:
        return Scorer(self.tree, self.r @ self.c1, self.r @ self.c2, self.q)


class Scorer:
    """Exactly normalised log-probabilities of words after two context words."""

    def __init__(self, tree: Tree, r1: np.ndarray, r2: np.ndarray, q: list[np.ndarray]):
        self.tree, self.r1, self.r2, self.q = tree, r1, r2, q
        length = lambda x: float(np.sqrt((x * x).sum(axis=1).max(initial=0)))
        #: No score is larger; if this is small, exponentials need no shift.
        self.bound = max((length(r1) + length(r2)) * length(x[:, :-1]) + float(np.abs(x[:, -1]).max(initial=0)) for x in q)

    def _log_softmax(self, pred: np.ndarray, q: np.ndarray, mine: np.ndarray) -> np.ndarray:
        x = pred @ q.T
        own = x[np.arange(len(mine)), mine]
        if self.bound > 60:
            m = x.max(axis=1)
            x -= m[:, None]
            own -= m
        return own - np.log(np.exp(x, out=x).sum(axis=1))

    def log_p(self, ids: np.ndarray, h1: np.ndarray, h2: np.ndarray) -> np.ndarray:
        out = np.empty(len(ids), np.float32)
        for at in range(0, len(ids), 16 * BATCH):
            here = slice(at, at + 16 * BATCH)
            out[here] = self._log_p(ids[here], h1[here], h2[here])
        return out

    def _log_p(self, ids: np.ndarray, h1: np.ndarray, h2: np.ndarray) -> np.ndarray:
        tree, step = self.tree, BATCH // 4
        pred = np.ones((len(ids), self.r1.shape[1] + 1), np.float32)
        np.add(self.r1.take(h1, axis=0), self.r2.take(h2, axis=0), out=pred[:, :-1])
        out, mine = np.empty(len(ids), np.float32), tree.first(ids)
        for at in range(0, len(ids), step):
            out[at : at + step] = self._log_softmax(pred[at : at + step], self.q[0], mine[at : at + step])
        if tree.levels == 1:
            return out
        below = np.flatnonzero(ids >= tree.direct)
        below = below[np.argsort(ids[below])]
        tail, pred, got = ids[below] - tree.direct, pred.take(below, axis=0), np.zeros(len(below), np.float32)
        for k in range(1, tree.levels):
            mine = tail // tree.width[k]
            parent = mine // tree.branch
            cuts = np.flatnonzero(parent[1:] != parent[:-1]) + 1
            for lo, hi in zip([0, *cuts.tolist()], [*cuts.tolist(), len(tail)], strict=True):
                for at in range(lo, hi, step):
                    to, c = min(hi, at + step), parent[lo] * tree.branch
                    got[at:to] += self._log_softmax(pred[at:to], self.q[k][c : c + tree.branch], mine[at:to] - c)
        out[below] += got
        return out


def with_ends(words: np.ndarray, ends: np.ndarray, end: int) -> tuple[np.ndarray, np.ndarray]:
    """The words' numbers with ``end`` after each text, and where texts start."""
    last = ends + np.arange(len(ends))
    out = np.full(len(words) + len(ends), end, np.int64)
    own = np.ones(len(out), bool)
    own[last] = False
    out[own] = words
    return out, np.concatenate(([0], last[:-1] + 1))


def contexts(ids: np.ndarray, starts: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The token before each and the one before that; ends of texts stand before a text."""
    h1 = np.concatenate(([END], ids[:-1]))
    h2 = np.concatenate(([END, END], ids[:-2]))[: len(ids)]
    h2[starts] = END
    return h1, h2


def _averaged(rows: DataFrame, n_params: int) -> tuple[np.ndarray | None, int]:
    """Token-weighted mean of the tasks' parameters; blocks are summed in a stream."""

    def add(batches):
        sums: dict[int, np.ndarray] = {}
        seen: Counter = Counter()
        for batch in batches:
            for block, tokens, data in zip(*(batch.column(c).to_pylist() for c in ("block", "tokens", "data")), strict=True):
                x = np.frombuffer(data, np.float32).astype(np.float64) * tokens
                sums[block] = sums[block] + x if block in sums else x
                seen[block] += tokens
        yield pa.RecordBatch.from_arrays([pa.array(list(sums), pa.int32()), pa.array([seen[k] for k in sums], pa.int64()), pa.array([(x / seen[k]).astype(np.float32).tobytes() for k, x in sums.items()], pa.binary())], ["block", "tokens", "data"])

    n = -(-n_params // BLOCK)
    got = rows.repartition(min(n, rows.sparkSession.sparkContext.defaultParallelism), "block").mapInArrow(add, rows.schema).collect()  # one row per block
    if not got:
        return None, 0
    flat = np.zeros(n_params, np.float32)
    for block, _, data in got:
        x = np.frombuffer(data, np.float32)
        flat[block * BLOCK : block * BLOCK + len(x)] = x
    return flat, got[0].tokens


def train(docs: DataFrame, vocab: list[bytes], counts: np.ndarray) -> Model:
    """NCE over all of ``docs`` (doc_id, text); ``counts``: of the end, of all unknown words, of the words."""
    p = (counts + 1.0) / (counts + 1.0).sum()
    model = Model(len(p), DIM, log_p=np.log(p))
    sc = docs.sparkSession.sparkContext
    words = sc.broadcast({w: i + 2 for i, w in enumerate(vocab)})
    for r in range(ROUNDS):
        shared = sc.broadcast((model.flat, p))

        def run(batches, shared=shared, r=r):
            ids_of, (flat, p) = words.value, shared.value
            mine, state = Model(len(p), DIM, flat), Model(len(p), DIM, np.full(len(flat), 1e-8))
            noise = Noise(mine.tree, p)
            rng = np.random.default_rng([r, TaskContext.get().partitionId()])
            seen = 0
            for batch in batches:
                texts = batch.column("text")
                for here in blocks(texts, 2 << 20):
                    distinct, at, ends = split_words(texts[here], lower=True)
                    own = np.array([ids_of.get(w, UNK) for w in distinct], np.int64)
                    ids, starts = with_ends(own[at], ends, END)
                    h1, h2 = contexts(ids, starts)
                    order = rng.permutation(len(ids))
                    for a in range(0, len(ids), BATCH):
                        o = order[a : a + BATCH]
                        mine.train(ids[o], h1[o], h2[o], noise, state, rng)
                    seen += len(ids)
            if seen:
                data = [mine.flat[at : at + BLOCK].tobytes() for at in range(0, len(flat), BLOCK)]
                yield pa.RecordBatch.from_arrays([pa.array(range(len(data)), pa.int32()), pa.array([seen] * len(data), pa.int64()), pa.array(data, pa.binary())], ["block", "tokens", "data"])

        part = docs.where(fold("doc_id", 7 * ROUNDS) % ROUNDS == r) if ROUNDS > 1 else docs
        flat, seen = _averaged(part.select("text").coalesce(sc.defaultParallelism).mapInArrow(run, "block int, tokens long, data binary"), len(model.flat))
        if seen:
            model = Model(len(p), DIM, flat)
        shared.unpersist()
    words.unpersist()
    return model


def score(docs: DataFrame, learn_from=None, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Per input row: doc_id, n_tokens, n_known, train_tokens, base_score, score.

    ``learn_from``: condition on doc_id (a Column) of the training rows; all rows if None. Null, empty and
    blank texts have the end as their only token. Repeated rows are scored one by one; a null id stays
    null. With no training row every count is 0. An empty table gives an empty result. Other columns
    are not read. Scores are log10; a text's score is finite whatever its words.
    """
    spark = docs.sparkSession
    base = id_and_text(docs, id_col, text_col)
    known = base if learn_from is None else base.where(learn_from)
    work = Workspace(spark, "lm")
    counts = work.write(word_counts(known), "counts")
    total = counts.agg(F.coalesce(F.sum("c"), F.lit(0)).alias("n"), F.count("*").alias("v")).first()
    n, v = total.n, total.v
    in_model = counts.where((F.col("token") != F.lit(END_KEY)) & (F.col("c") >= least_count(n))).count()
    in_model = min(in_model, LARGEST)
    head = counts.where(F.col("token") != F.lit(END_KEY)).orderBy(F.desc("c"), "token").limit(max(HEAD, in_model)).toArrow()
    words, freq = head.column("token").to_pylist(), np.array(head.column("c").to_pylist(), np.float64)
    ends_seen = sum(x.c for x in counts.where(F.col("token") == F.lit(END_KEY)).collect())
    rest = n - ends_seen - freq[:in_model].sum()  # tokens of words outside the model
    model = train(known, words[:in_model], np.concatenate(([ends_seen, rest], freq[:in_model])))
    shares = rest + (v - (1 if ends_seen else 0) - in_model) + 1  # counts plus one of those words, and one for unseen words
    floor = n + v + 1
    log_base = np.log10((freq + 1) / floor)
    log_share = np.where(np.arange(len(words)) < in_model, 0.0, np.log10((freq + 1) / shares))
    best = model.scorer()
    shared = spark.sparkContext.broadcast(({w: i for i, w in enumerate(words)}, log_base, log_share, len(model.r), best.r1, best.r2, best.q))
    end_base = float(np.log10((ends_seen + 1) / floor))

    def run(batches):
        rank_of, log_base, log_share, vocab, *arrays = shared.value
        scorer = Scorer(Tree(vocab), *arrays)
        uid = TaskContext.get().partitionId() << 33
        names = ["uid", "doc_id", "token", "tf", "n_tokens", "n_known", "base", "score"]
        kinds = [pa.int64(), pa.int64(), pa.binary(), pa.int64(), pa.int64(), pa.int64(), pa.float64(), pa.float64()]
        rows_of = lambda *columns: pa.RecordBatch.from_arrays([pa.array(x, k) for x, k in zip(columns, kinds, strict=True)], names)
        for batch in batches:
            texts = batch.column("text")
            for here in blocks(texts, 4 << 20):
                distinct, at, ends = split_words(texts[here], lower=True)
                rank = np.array([rank_of.get(w, -1) for w in distinct], np.int64)
                flat, starts = with_ends(rank[at], ends, -2)
                ids = np.where(flat == -2, END, np.where((flat < 0) | (flat >= in_model), UNK, flat + 2))
                lp = scorer.log_p(ids, *contexts(ids, starts)).astype(np.float64) / np.log(10)
                seen = flat >= 0
                b = np.where(flat == -2, end_base, 0.0)
                b[seen] = log_base[flat[seen]]
                lp[seen] += log_share[flat[seen]]
                doc_ids, k = batch.column("doc_id")[here], len(ends)
                uids = np.arange(uid, uid + k)
                uid += k
                n_tokens = np.diff(starts, append=len(flat))
                n_known = np.add.reduceat(seen | ((flat == -2) & (ends_seen > 0)), starts, dtype=np.int64)
                yield rows_of(uids, doc_ids, [b" %d" % u for u in uids.tolist()], np.zeros(k, np.int64), n_tokens, n_known, np.add.reduceat(b, starts), np.add.reduceat(lp, starts))
                # words that the task has no counts of, by document
                rare = np.flatnonzero(rank[at] < 0)
                if len(rare):
                    owner = np.searchsorted(ends, rare, side="right")
                    pair, tf = np.unique(owner * len(distinct) + at[rare], return_counts=True)
                    owner, word, zero = pair // len(distinct), pair % len(distinct), np.zeros(len(pair), np.int64)
                    yield rows_of(uids[owner], doc_ids.take(pa.array(owner)), [distinct[i] for i in word.tolist()], tf, zero, zero, zero.astype(float), zero.astype(float))

    parts = base.mapInArrow(run, "uid long, doc_id long, token binary, tf long, n_tokens long, n_known long, base double, score double")
    c = F.coalesce("c", F.lit(0))
    full = parts.join(counts, "token", "left").groupBy("uid", "doc_id").agg(
        F.sum("n_tokens").alias("n_tokens"),
        F.sum(F.col("n_known") + F.when(c > 0, F.col("tf")).otherwise(0)).alias("n_known"),
        F.sum(F.col("base") + F.col("tf") * F.log10((c + 1) / F.lit(float(floor)))).alias("base_score"),
        F.sum(F.col("score") + F.col("tf") * F.log10((c + 1) / F.lit(float(shares)))).alias("score"),
    )
    return full.select("doc_id", "n_tokens", "n_known", F.lit(n).cast("long").alias("train_tokens"), "base_score", "score")


def held_out_score(docs: DataFrame, modulus: int = 7, held: int = 2) -> DataFrame:
    """``score`` learnt from the rows whose fold is not ``held``; adds held_out."""
    got = score(docs, fold("doc_id", modulus) != held)
    return got.select("doc_id", (fold("doc_id", modulus) == held).alias("held_out"), "n_tokens", "n_known", "train_tokens", "base_score", "score")
