"""MinHash near-duplicates: SuperMinHash signatures, banding, exact verification, union-find grouping.

*Signature.* In a SuperMinHash every element takes every slot once, with integer ranks that are a
permutation of the slots, plus a random fraction; a slot keeps its least value. The number of slots
``m`` is prime here and an element's permutation is ``rank j -> slot (a + j*s) mod m`` with ``a`` and
``s != 0`` drawn from its hash. Affine maps over a prime field are doubly transitive, so any two slots
get the same joint distribution of ranks as under full random permutations: the estimate is unbiased
and has SuperMinHash's lower variance, and the ranks of all elements are a vector operation. Rank 0 is
done for all elements; a document stops as soon as all its slots are below the next rank, which for a
document of over m*ln(m) elements is after rank 0.

*Grouping.* Equal sets are one class, represented by its smallest id (one aggregation on a 128-bit
digest of the set). Representatives are put into band buckets; in every bucket each member is compared
with the bucket's smallest member, on full sets. Verified links are grouped (union-find inside the
partitions, then rounds of minimum labels with pointer jumping). Buckets that still hold more than one
component get every pair that crosses components compared: pairs that are connected already can't
change the result and are never formed. Buckets of up to SMALL members list these pairs; larger ones are
cut into blocks of bounded size that meet two at a time. There sketches tell which members have candidates;
only for these the full sets are fetched, and only links come out.
No step sees an unbounded group in one task.

A pair with similarity J shares a band with probability 1-(1-J^4)^31, over 0.9999999 at J = 0.8.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import WordHash, Workspace, give_back, id_and_text, map_arrow, mix64, words_of

SLOTS, ROWS = 127, 4
BANDS = SLOTS // ROWS
#: Open buckets up to this size list their pairs; larger ones are compared block by block and list links only.
SMALL = 64
BLOCK = 1024  # members of a large bucket that meet at once
#: Of the 248 bits of two sketches 25 are expected to differ at similarity 0.8, with a deviation of 5.7; more
#: than this differ with probability 1e-7, as rare as a pair without a common band. Holds for buckets of any size.
MOST_UNEQUAL = 56
#: Ids that are sent to all executors, so that texts stay where they are; more of them meet the texts in a shuffle.
MOST_SENT = 4_000_000
_FAR = np.int64(1 << 62)


def shingle_set(hashes: np.ndarray, width: int) -> np.ndarray:
    """Sorted distinct 64-bit hashes of the word windows; of the whole sequence if it is shorter."""
    n = len(hashes)
    if n == 0:
        return np.empty(0, np.uint64)
    k = min(width, n)
    acc = np.zeros(n - k + 1, np.uint64)
    with np.errstate(over="ignore"):
        for i in range(k):
            acc = mix64(acc ^ hashes[i : n - k + 1 + i]) + np.uint64(k)
    acc.sort()
    return acc[np.concatenate(([True], acc[1:] != acc[:-1]))]


def signatures(elements: np.ndarray, sizes: np.ndarray, m: int = SLOTS) -> np.ndarray:
    """SuperMinHash signatures of consecutive sets: int64 array (sets, m), rank in the high bits.

    A set without elements keeps the largest value in all slots.
    """
    n_sets = len(sizes)
    out = np.full(n_sets * m, _FAR, np.int64)
    with np.errstate(over="ignore"):
        h = mix64(elements)
        owner = np.repeat(np.arange(n_sets, dtype=np.int64), sizes)
        a = (h % np.uint64(m)).astype(np.int64)
        s = ((h >> np.uint64(32)) % np.uint64(m - 1)).astype(np.int64) + 1
        for rank in range(m):
            r = (mix64(h ^ np.uint64((rank + 1) * 0x1000193)) >> np.uint64(24)).astype(np.int64)
            np.minimum.at(out, owner * m + a, r | (np.int64(rank) << np.int64(40)))
            worst = out.reshape(n_sets, m).max(axis=1)
            on = (worst >= (np.int64(rank + 1) << np.int64(40)))[owner]
            if not on.any():
                break
            h, owner, s = h[on], owner[on], s[on]
            a = (a[on] + s) % m
    return out.reshape(n_sets, m)


def estimate(x: np.ndarray, y: np.ndarray) -> float:
    """Similarity estimated from two signatures: the share of equal slots."""
    return float(np.mean(x == y))


def bands_of(sig: np.ndarray) -> np.ndarray:
    """One 64-bit key per band of four slots, each slot reduced to 16 bits: also the compact signature."""
    n = sig.shape[1] // ROWS
    with np.errstate(over="ignore"):
        short = mix64(sig[:, : n * ROWS].astype(np.uint64)) & np.uint64(0xFFFF)
    lanes = short.reshape(len(sig), n, ROWS)
    return sum(lanes[:, :, i] << np.uint64(16 * i) for i in range(ROWS)).view(np.int64)


def sketch_of(keys: np.ndarray) -> np.ndarray:
    """Four 64-bit integers per signature: the two lowest bits of each of the 124 short slots."""
    lanes = np.ascontiguousarray(keys).view(np.uint16).reshape(len(keys), -1)
    planes = [np.packbits((lanes >> i) & 1, axis=1) for i in range(2)]
    return np.ascontiguousarray(np.concatenate([np.pad(p, ((0, 0), (0, 16 - p.shape[1]))) for p in planes], axis=1)).view(np.int64)


def _sets(batch: pa.RecordBatch, hasher: WordHash, width: int):
    for text in batch.column("text"):
        text = text.as_py()
        yield shingle_set(hasher(text.encode("utf-8", "surrogatepass").lower().split()), width) if text else np.empty(0, np.uint64)


def sketch(docs: DataFrame, width: int) -> DataFrame:
    """Per row: doc_id, n_shingles, digest of the set (null if empty), band keys, sketch of the signature."""

    def run(batches):
        import xxhash

        hasher = WordHash()
        for batch in batches:
            for at in range(0, batch.num_rows, 512):
                part = batch.slice(at, 512)
                sets = list(_sets(part, hasher, width))
                sizes = np.array([len(x) for x in sets], np.int64)
                keys = bands_of(signatures(np.concatenate(sets), sizes))
                digest = [xxhash.xxh3_128_digest(x.tobytes()) if len(x) else None for x in sets]
                flat = pa.ListArray.from_arrays(pa.array(np.arange(len(sets) + 1, dtype=np.int32) * keys.shape[1]), pa.array(keys.ravel()))
                yield pa.RecordBatch.from_arrays([part.column("doc_id"), pa.array(sizes), pa.array(digest, pa.binary()), flat, *(pa.array(x) for x in sketch_of(keys).T)], ["doc_id", "n_shingles", "digest", "bands", "s0", "s1", "s2", "s3"])
        del hasher
        give_back()

    return docs.mapInArrow(run, "doc_id long, n_shingles long, digest binary, bands array<long>, s0 long, s1 long, s2 long, s3 long")


def full_sets(docs: DataFrame, width: int) -> DataFrame:
    hasher = WordHash()

    def run(batch):
        for at in range(0, batch.num_rows, 512):
            part = batch.slice(at, 512)
            sets = list(_sets(part, hasher, width))
            ends = np.concatenate(([0], np.cumsum([len(x) for x in sets]))).astype(np.int32)
            flat = pa.ListArray.from_arrays(pa.array(ends), pa.array(np.concatenate(sets).view(np.int64)))
            yield pa.RecordBatch.from_arrays([part.column("doc_id"), flat], ["doc_id", "elements"])

    return map_arrow(docs, run, "doc_id long, elements array<long>")


def compared(pairs: DataFrame, sets: DataFrame, percent: int) -> DataFrame:
    """(a, b, similarity, linked) of pairs by their full sets; linked is an exact comparison of integers."""
    left = sets.select(F.col("doc_id").alias("a"), F.col("elements").alias("ea"))
    right = sets.select(F.col("doc_id").alias("b"), F.col("elements").alias("eb"))
    x = pairs.join(left, "a").join(right, "b").select("a", "b", F.size("ea").alias("na"), F.size("eb").alias("nb"), F.size(F.array_intersect("ea", "eb")).alias("both"))
    union = F.col("na") + F.col("nb") - F.col("both")
    return x.select("a", "b", (F.col("both") / union).alias("similarity"), (100 * F.col("both") >= percent * union).alias("linked"))


def verified(pairs: DataFrame, sets: DataFrame, percent: int) -> DataFrame:
    return compared(pairs, sets, percent).where("linked").select("a", "b").distinct()


def _block_candidates(t, percent: int):
    """(x, y, [(i, places in y)]): pairs across components between two blocks of one bucket (or inside one block)
    that may be links.

    Three vector tests leave few pairs: sizes; distances to the hub (one minus the similarity is a metric, so
    members whose distances to the hub differ by more than a link's can't be linked); bit sketches. A pair is
    left to the first bucket that it shares.
    """
    t = t.sort_values("doc_id", ignore_index=True)
    x, y = t[t.block == t.one.iloc[0]], t[t.block == t.two.iloc[0]]
    found, band, same = [], int(t.band.iloc[0]), t.one.iloc[0] == t.two.iloc[0]
    if len(x) and len(y):
        xs, ys = (np.stack([v[f"s{i}"].to_numpy() for i in range(4)], axis=1).view(np.uint64) for v in (x, y))
        xb, yb = (np.stack(v["bands"].to_numpy()) for v in (x, y))
        xi, yi, xn, yn = x.doc_id.to_numpy(), y.doc_id.to_numpy(), x.n.to_numpy(), y.n.to_numpy()
        xc, yc, xj, yj = x.component.to_numpy(), y.component.to_numpy(), x.j.to_numpy(float), y.j.to_numpy(float)
        for i in range(len(xi)):
            ok = (yc != xc[i]) & (100 * np.minimum(yn, xn[i]) >= percent * np.maximum(yn, xn[i])) & ~(np.abs(yj - xj[i]) > 1 - percent / 100 + 1e-9)
            if same:
                ok &= yi > xi[i]
            at = np.flatnonzero(ok)
            at = at[np.bitwise_count(ys[at] ^ xs[i]).sum(axis=1) <= MOST_UNEQUAL]
            at = at[(yb[at] == xb[i]).argmax(axis=1) == band]
            if len(at):
                found.append((i, at))
    return x, y, found


def _block_members(t, percent: int):
    """The members of two blocks that have a candidate there: only their full sets are needed."""
    x, y, found = _block_candidates(t, percent)
    keep = {x.doc_id.iloc[i] for i, _ in found}.union(*(y.doc_id.to_numpy()[at].tolist() for _, at in found))
    return t[t.doc_id.isin(keep)][["band", "key", "one", "two", "doc_id"]]


def _block_links(t, percent: int):
    """The candidates of two blocks that are links by their full sets."""
    import pandas as pd

    x, y, found = _block_candidates(t, percent)
    out, xe, ye = [], list(x["elements"]), list(y["elements"])
    for i, at in found:
        for j in at:
            both = len(np.intersect1d(xe[i], ye[j], assume_unique=True))
            if 100 * both >= percent * (len(xe[i]) + len(ye[j]) - both):
                a, b = x.doc_id.iloc[i], y.doc_id.iloc[j]
                out.append((max(a, b), min(a, b)))
    return pd.DataFrame(out, columns=["a", "b"], dtype="int64")


def _local_union(batches):
    """Union-find over the links of one partition: (node, smallest node of its local group)."""
    parent: dict[int, int] = {}

    def root(x):
        while parent.setdefault(x, x) != x:
            parent[x] = parent[parent[x]]
            x = parent[x]
        return x

    for batch in batches:
        for a, b in zip(batch.column("a").to_pylist(), batch.column("b").to_pylist(), strict=True):
            a, b = root(a), root(b)
            if a != b:
                parent[max(a, b)] = min(a, b)
    nodes = list(parent)
    yield pa.RecordBatch.from_arrays([pa.array(nodes, pa.int64()), pa.array([root(x) for x in nodes], pa.int64())], ["a", "b"])


def components(links: DataFrame, work: Workspace, name: str) -> DataFrame:
    """Connected components of links (a, b): (node, component), component the smallest id.

    After local union-find, each round gives a node the least label among its own and its neighbours',
    then follows labels of labels; the number of rounds grows with the logarithm of a path's length.
    """
    star = links.mapInArrow(_local_union, "a long, b long").distinct()
    edges = work.write(star.where("a <> b").union(star.where("a <> b").select("b", "a")), f"{name}-edges")
    label = work.write(edges.groupBy("a").agg(F.min("b").alias("m")).select(F.col("a").alias("node"), F.least("a", "m").alias("component")), f"{name}-0")
    step = 0
    while True:
        step += 1
        near = edges.join(label.select(F.col("node").alias("b"), "component"), "b").groupBy(F.col("a").alias("node")).agg(F.min("component").alias("m"))
        low = label.join(near, "node").select("node", F.col("component").alias("old"), F.least("component", "m").alias("component"))
        up = label.select(F.col("node").alias("component"), F.col("component").alias("top"))
        low = low.join(up, "component").select("node", "old", F.least("component", "top").alias("component"))
        low = work.write(low, f"{name}-{step}")
        done = low.where("old <> component").isEmpty()
        label = low.select("node", "component")
        if done:
            return label


def _to_texts(ids: DataFrame) -> DataFrame:
    """``ids``, to be joined with texts: as a broadcast if there are at most ``MOST_SENT``."""
    return F.broadcast(ids) if ids.limit(MOST_SENT + 1).count() <= MOST_SENT else ids


def near_duplicates(docs: DataFrame, width: int = 5, percent: int = 80, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row per input row: doc_id, n_shingles, component_id (smallest id reachable), kept.

    Words are lower-cased (A-Z); a text of fewer than ``width`` words has its whole sequence as its one
    shingle. Null, empty and blank texts have no shingle: linked with nothing, kept. Rows that share an
    id are one node and get the same component. Rows with a null id are linked with nothing: null
    component, kept. An empty table gives an empty result. Columns besides id and text are not read.
    """
    spark = docs.sparkSession
    work = Workspace(spark, "near-dup")
    base = id_and_text(docs, id_col, text_col)
    rows = work.write(sketch(base, width), "sketch")
    linked = rows.where(F.col("doc_id").isNotNull() & F.col("digest").isNotNull())
    first = linked.groupBy("digest").agg(F.min("doc_id").alias("rep"))
    member = work.write(linked.select("doc_id", "digest", "n_shingles").distinct().join(first, "digest").select("doc_id", "rep", F.col("n_shingles").alias("n")), "classes")
    copies = member.where("doc_id <> rep").select(F.col("doc_id").alias("a"), F.col("rep").alias("b")).distinct()

    key = linked.join(member.where("doc_id = rep").select("doc_id", "rep"), "doc_id", "left_semi").select("doc_id", F.col("n_shingles").alias("n"), F.posexplode("bands").alias("band", "key"))
    shared = key.groupBy("band", "key").agg(F.min(F.struct("doc_id", "n")).alias("hub"), F.count("*").alias("c")).where("c > 1").drop("c")
    bucket = work.write(key.join(shared, ["band", "key"]).select("band", "key", "doc_id", "n", "hub"), "buckets")
    near = lambda x, y: (100 * F.least(x, y) >= percent * F.greatest(x, y))  # noqa: E731  no other pair can reach it
    pairs = work.write(bucket.where((F.col("doc_id") != F.col("hub.doc_id")) & near(F.col("n"), F.col("hub.n"))).select(F.col("doc_id").alias("a"), F.col("hub.doc_id").alias("b")).distinct(), "pairs")
    in_buckets = work.write(bucket.select("doc_id").distinct(), "in-buckets")
    sets = work.write(full_sets(base.join(_to_texts(in_buckets), "doc_id", "left_semi"), width), "sets")
    to_hub = work.write(compared(pairs, sets, percent), "to-hub")
    links = to_hub.where("linked").select("a", "b").distinct()
    groups = components(links, work, "groups")

    mine = bucket.select("band", "key", "doc_id", "n", F.col("hub.doc_id").alias("hub")).join(groups.withColumnRenamed("node", "doc_id"), "doc_id", "left").withColumn("component", F.coalesce("component", "doc_id"))
    sized = mine.groupBy("band", "key", "component").agg(F.count("*").alias("c"))
    open_ = sized.groupBy("band", "key").agg(F.count("*").alias("k"), F.sum("c").alias("size"), F.max(F.struct("c", "component")).alias("top")).where("k > 1").select("band", "key", "size", F.col("top.component").alias("main"))
    rest = work.write(mine.join(open_, ["band", "key"]), "open")
    crosses = (F.col("ca") != F.col("cb")) & ((F.col("cb") == F.col("main")) | (F.col("ca") < F.col("cb"))) & near(F.col("na"), F.col("nb"))

    def sides(rows, *more):
        x = rows.where("component <> main").select("band", "key", F.col("doc_id").alias("a"), F.col("n").alias("na"), F.col("component").alias("ca"), *(F.col(m).alias(f"{m}_a") for m in more))
        return x, rows.select("band", "key", F.col("doc_id").alias("b"), F.col("n").alias("nb"), F.col("component").alias("cb"), "main", *(F.col(m).alias(f"{m}_b") for m in more))

    sketches = [f"s{i}" for i in range(4)]
    marks = linked.select("doc_id", *sketches, "bands").dropDuplicates(["doc_id"])
    few, many = rest.where(F.col("size") <= SMALL), rest.where(F.col("size") > SMALL)
    if not few.isEmpty():
        x, y = sides(few.join(marks.drop("bands"), "doc_id"), *sketches)
        unequal = sum(F.bit_count(F.col(f"{c}_a").bitwiseXOR(F.col(f"{c}_b"))) for c in sketches)
        cross = x.join(y, ["band", "key"]).where(crosses & (unequal <= MOST_UNEQUAL)).select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).distinct().join(pairs, ["a", "b"], "left_anti")
        links = links.union(work.write(verified(work.write(cross, "cross"), sets, percent), "more"))
    if not many.isEmpty():
        near_hub = to_hub.groupBy(F.col("a").alias("doc_id"), F.col("b").alias("hub")).agg(F.max("similarity").alias("j"))
        many = many.join(near_hub, ["doc_id", "hub"], "left").withColumn("j", F.when(F.col("doc_id") == F.col("hub"), 1.0).otherwise(F.col("j")))
        blocks = F.ceil(F.col("size") / BLOCK).cast("int")
        many = work.write(many.join(marks, "doc_id").withColumn("block", F.pmod(F.xxhash64("doc_id"), blocks).cast("int")).withColumn("blocks", blocks).drop("hub", "size", "main"), "members")
        many = many.withColumn("other", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1))).withColumn("one", F.least("block", "other")).withColumn("two", F.greatest("block", "other")).drop("other", "blocks")
        keys = ["band", "key", "one", "two"]
        needed = work.write(many.groupBy(*keys).applyInPandas(lambda t: _block_members(t, percent), "band int, key long, one int, two int, doc_id long"), "needed")
        found = many.join(needed, [*keys, "doc_id"], "left_semi").join(sets, "doc_id").groupBy(*keys).applyInPandas(lambda t: _block_links(t, percent), "a long, b long")
        links = links.union(work.write(found.distinct(), "most"))
    groups = components(links.union(copies), work, "all")
    return rows.select("doc_id", "n_shingles").join(groups.withColumnRenamed("node", "doc_id"), "doc_id", "left").select("doc_id", "n_shingles", F.coalesce("component", "doc_id").alias("component_id"), (F.col("doc_id") == F.coalesce("component", "doc_id")).alias("k")).select("doc_id", "n_shingles", "component_id", F.coalesce("k", F.lit(True)).alias("kept"))


def deduplicated(docs: DataFrame, width: int = 5, percent: int = 80, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """The rows of ``docs``, all columns, that stay: one of each group; of rows that share an id, one.

    Rows with a null id, and texts without a shingle under an id of their own, all stay.
    """
    work = Workspace(docs.sparkSession, "dedup")
    marks = work.write(near_duplicates(docs, width, percent, id_col, text_col).select(F.col("doc_id").alias("__id"), "kept"), "marks")
    gone = work.write(marks.where("not kept").select("__id").distinct(), "gone")  # rows that share an id go or stay together
    stay = docs.join(_to_texts(gone), F.col(id_col).cast("long") == F.col("__id"), "left_anti")
    again = marks.where("__id is not null").groupBy("__id").count().where("count > 1").select("__id")
    if again.isEmpty():
        return stay
    same = F.col(id_col).cast("long") == F.col("__id")
    return stay.join(again, same, "left_anti").unionByName(stay.join(again, same, "left_semi").dropDuplicates([id_col]))
