"""Every operator on awkward rows, and against brute force on a small table."""

import hashlib
import zlib
from collections import Counter

import numpy as np
import pytest

from boxforest.llm import common, language_id, line_quality, lm_score, media, mixing, near_dup, packing, sstable, tokens, tool_calls, toxicity

LONG = " ".join(f"w{i % 977}" for i in range(60_000))
ROWS = [(1, None), (2, ""), (3, " \n\t"), (4, "a b c d e f g h i j"), (5, "a b c d e f g h i j"), (6, "A B c D e f g h i j"), (7, "one"), (7, "one"), (None, "x y z"), (8, LONG), (9, "tab\tvert\x0bform\x0c nbsp x"), (10, "é ç ß 漢字 <|endoftext|> it's"), (11, "same line | # $\n \t\nsame line | # $\nother\nsame line | # $\n")]


@pytest.fixture(scope="module")
def odd(spark):
    """Null, empty, blank, equal, repeated, long texts; columns that clash with what operators make."""
    rows = [(i, t, "en" if k % 2 else None, None if k == 3 else f"s{k % 3}", 1.0, True, 5, "x") for k, (i, t) in enumerate(ROWS)]
    return spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, score double, kept boolean, n_tokens int, token string")


@pytest.fixture(scope="module")
def none(odd):
    return odd.limit(0)


@pytest.fixture(scope="module")
def labels(spark):
    return spark.createDataFrame([(4, 1, 0), (5, 1, 0), (8, 0, 1), (9, None, None), (None, 1, 1), (10, 7, 7)], "doc_id long, quality int, toxic int")


def words(t):
    return t.encode().split() if t else []


def test_lm(odd, none):
    got = lm_score.held_out_score(odd).collect()
    assert len(got) == len(ROWS) and lm_score.held_out_score(none).collect() == []
    c = Counter()
    for i, t in ROWS:
        if (0 if i is None else zlib.crc32(str(i).encode()) % 7) != 2:
            c.update(w.lower() for w in words(t))
            c[b"\n"] += 1
    n, v = sum(c.values()), len(c)
    by = {r.doc_id: r for r in got}
    for i, t in ROWS:
        toks = [w.lower() for w in words(t)] + [b"\n"]
        assert by[i].n_tokens == len(toks) and by[i].train_tokens == n
        assert by[i].n_known == sum(c[w] > 0 for w in toks)
        assert abs(by[i].base_score - sum(np.log10((c[w] + 1) / (n + v + 1)) for w in toks)) < 1e-6
        assert np.isfinite(by[i].score) and by[i].score <= 0


def brute_objective(flat, m, ids, h1, h2, noise, first, lower):
    """The mean NCE objective by loops in double precision, the parameters read from one vector."""
    dim, tree, sig = m.dim, m.tree, lambda x: 1 / (1 + np.exp(-x))
    shapes = [(m.vocab, dim), (dim, dim), (dim, dim), *((n, dim + 1) for n in tree.nodes)]
    parts, at = [], 0
    for s in shapes:
        parts.append(flat[at : at + s[0] * s[1]].reshape(s))
        at += s[0] * s[1]
    r, c1, c2, *q = parts
    total, t, tails = 0.0, 0, [i for i in ids if i >= tree.direct]
    for i, a, b in zip(ids, h1, h2, strict=True):
        v = np.append(r[a] @ c1 + r[b] @ c2, 1)
        node = i if i < tree.direct else tree.direct + (i - tree.direct) // tree.width[0]
        kp = lm_score.NOISE * noise.first
        total += np.log(sig(v @ q[0][node] - np.log(kp[node]))) + sum(np.log(sig(np.log(kp[x]) - v @ q[0][x])) for x in first)
        if i >= tree.direct:
            for k in range(1, tree.levels):
                lkp, node = noise.lower[k - 1][3], (i - tree.direct) // tree.width[k]
                total += np.log(sig(v @ q[k][node] - lkp[node]))
                for s in range(lm_score.SIBLINGS):
                    x = lower[k - 1][s * len(tails) + t]
                    total += np.log(sig(lkp[x] - v @ q[k][x]))
            t += 1
    return total / len(ids)


@pytest.mark.parametrize(("vocab", "levels"), [(30, 3), (6, 1)])
def test_nce_gradient(vocab, levels):
    rng = np.random.default_rng(5)
    p = rng.random(vocab)
    p /= p.sum()
    m = lm_score.Model(vocab, 3, log_p=np.log(p), direct=4, branch=3)
    assert m.tree.levels == levels
    m.flat += rng.normal(0, 0.3, len(m.flat)).astype(np.float32)
    noise = lm_score.Noise(m.tree, p)
    ids, h1, h2 = (rng.integers(0, vocab, 12) for _ in range(3))
    first, tail = rng.choice(len(noise.first), lm_score.NOISE, p=noise.first), ids[ids >= 4] - 4
    lower = [noise.siblings(k, tail // m.tree.width[k - 1], rng) for k in range(1, levels)]
    for k, x in enumerate(lower, 1):
        assert (x // m.tree.branch == np.tile(tail // m.tree.width[k - 1], lm_score.SIBLINGS)).all()
    found = lm_score.Model(vocab, 3, np.zeros(len(m.flat)), direct=4, branch=3)
    for name, g in m.gradients(ids, h1, h2, noise, first, lower).items():
        if isinstance(g, tuple):
            getattr(found, name)[g[0]] = g[1]
        else:
            getattr(found, name)[:] = g
    flat = m.flat.astype(np.float64)
    for at in range(len(flat)):
        up, down = flat.copy(), flat.copy()
        up[at] += 1e-5
        down[at] -= 1e-5
        want = (brute_objective(up, m, ids, h1, h2, noise, first, lower) - brute_objective(down, m, ids, h1, h2, noise, first, lower)) / 2e-5
        assert abs(want - found.flat[at]) < 1e-3


def test_lm_beats_its_base(spark, sf):
    got = lm_score.held_out_score(common.documents(spark, "/root/testdata/sf0.01")).where("held_out").toPandas()
    assert got.score.sum() > got.base_score.sum()


def test_toxicity(odd, none, labels):
    got = toxicity.held_out_score(odd, labels).collect()
    assert len(got) == len(ROWS) and all(0 <= r.score <= 1 and r.predicted == (r.score >= 0.5) for r in got)
    assert toxicity.held_out_score(none, labels).collect() == []
    assert len(toxicity.score(odd, labels.limit(0)).collect()) == len(ROWS)
    assert len({r.score for r in got if r.doc_id in (4, 5)}) == 1
    assert toxicity.without_toxic(odd, labels).columns == odd.columns


def brute_net(net, doc, shift=None):
    """The score by loops: sums of embeddings, every window of every width, maxima, one logistic unit."""
    x = [sum(net.emb[b].astype(float) for b in word) for word in doc] or [np.zeros(toxicity.DIM)]
    act = []
    for w in net.w:
        windows = [sum(x[i + j] @ w[j] for j in range(len(w)) if i + j < len(x)) for i in range(len(x))]
        act += np.max(windows, axis=0).tolist()
    z = np.maximum(np.array(act) + net.bias, 0) @ net.out[:-1] + net.out[-1]
    return 1 / (1 + np.exp(-z))


@pytest.fixture(scope="module")
def small_net():
    rng = np.random.default_rng(2)
    net = toxicity.Net(rng.normal(size=toxicity.BUCKETS).astype(np.float32))
    net.bias += rng.normal(0, 0.1, net.bias.shape).astype(np.float32)
    bucket = toxicity.Buckets()
    return net, [bucket(t) for t in ("a clown eats clowns, often", "", "one", "two words", "Never mind the ending of this; it ends here")]


def test_toxicity_scores_equal_loops(small_net):
    net, docs = small_net
    assert np.allclose(net.scores(docs), [brute_net(net, d) for d in docs], atol=1e-5)


def test_toxicity_gradients_equal_differences(small_net):
    net, docs = small_net
    y, weight = np.array([1.0, 0, 1, 0, 1]), np.array([1, 2, 0.5, 1, 3.0])

    def loss():
        p = np.array([brute_net(net, d) for d in docs])
        return -float((weight * (y * np.log(p) + (1 - y) * np.log(1 - p))).mean())

    g_w, g_bias, g_out, keys, g_emb = net.gradients(docs, y, weight)
    full = np.zeros_like(net.emb)
    full[keys] = g_emb
    rng = np.random.default_rng(0)
    own = sorted({int(b) for d in docs for b in d.ravel()} - {toxicity.BUCKETS})
    for value, grad, places in [(w, g, [tuple(rng.integers(0, w.shape)) for _ in range(6)]) for w, g in zip(net.w, g_w, strict=True)] + [
        (net.bias, g_bias, [(i,) for i in (0, 7, 20)]), (net.out, g_out, [(0,), (9,), (24,)]), (net.emb, full, [(b, int(rng.integers(toxicity.DIM))) for b in own[::3]])]:
        for at in places:
            old = value[at]
            value[at] = old + 1e-3
            up = loss()
            value[at] = old - 1e-3
            down = loss()
            value[at] = old
            assert abs((up - down) / 2e-3 - grad[at]) < 2e-3 * max(1, abs(grad[at]))


def test_toxicity_learns_what_the_start_cannot():
    """Toxic is a pair of words side by side; either alone is in clean texts, so a start by single words fails."""
    rng = np.random.default_rng(6)
    fill = lambda n: [f"v{rng.integers(300)}" for _ in range(n)]
    texts, labels = [], []
    for i in range(600):
        w, bad = fill(20), i % 3 == 0
        at = int(rng.integers(0, 17))
        w[at : at + 3] = ["dark", "matter", "x"] if bad else ["dark", "x", "matter"] if i % 3 == 1 else ["matter", "x", "dark"]
        texts.append(" ".join(w))
        labels.append(int(bad))
    bucket, y = toxicity.Buckets(), np.array(labels[400:])
    docs = [bucket(t) for t in texts[400:]]
    net, _ = toxicity.calibrated(texts[:400], labels[:400], [None] * 400)
    start = toxicity.Net(toxicity.association([bucket(t) for t in texts[:400]], np.array(labels[:400], float)))
    best = lambda s: max(((s >= c) == y).mean() for c in np.unique(s))
    assert ((net.scores(docs) >= 0.5) == y).mean() > best(start.scores(docs)) + 0.1


def test_toxicity_pieces():
    net = toxicity.Net(np.random.default_rng(0).normal(size=toxicity.BUCKETS).astype(np.float32))
    ids = toxicity.Buckets()(LONG)
    whole = net.scores([ids])
    old, toxicity.PIECE = toxicity.PIECE, 1000
    try:
        assert np.allclose(net.scores([ids[:0], ids]), [net.scores([ids[:0]])[0], whole[0]])
    finally:
        toxicity.PIECE = old


def test_toxicity_held_out(spark):
    sf = "/root/testdata/sf0.01"
    lab = spark.read.parquet(f"{sf}/labels.parquet")
    got = toxicity.held_out_score(common.documents(spark, sf), lab).join(lab, "doc_id").where("held_out").toPandas()
    assert (got.predicted == got.toxic).mean() > 0.93


def test_toxicity_learns_from_all_labelled_rows(spark, monkeypatch):
    """With more rows than the driver fits, tasks count, train and calibrate on every one of them."""
    sf = "/root/testdata/sf0.01"
    docs, lab = common.documents(spark, sf), spark.read.parquet(f"{sf}/labels.parquet")
    text = {r.doc_id: r.text for r in docs.collect() if r.text is not None}
    texts: dict = {}
    for r in sorted(lab.collect(), key=lambda r: r.doc_id):
        if r.doc_id in text and r.toxic in (0, 1) and r.doc_id % 4:
            texts.setdefault(text[r.doc_id], r.toxic)
    seen, real = [], toxicity.counted
    monkeypatch.setattr(toxicity, "LOCAL", 50)
    monkeypatch.setattr(toxicity, "counted", lambda rows: seen.append(rows.select("text", "label").collect()) or real(rows))
    net, limits = toxicity.trained(docs, lab, "doc_id % 4 > 0")
    fitted = {r.text: r.label for r in seen[0]}
    assert fitted.items() <= texts.items() and 0.7 < len(fitted) / len(texts) < 0.9
    bucket = toxicity.Buckets()
    want = toxicity._counts([bucket(t) for t in fitted], np.array(list(fitted.values())))
    assert (real(spark.createDataFrame(list(fitted.items()), "text string, label int").repartition(3)) == want).all()
    held = [t for t in texts if t not in fitted]
    s, y = net.scores([bucket(t) for t in held]), np.array([texts[t] for t in held])
    f1 = lambda at: 2 * y[s >= at].sum() / ((s >= at).sum() + y.sum())
    assert f1(0.5) >= f1(toxicity.best_threshold(s, y)) - 0.02  # of all that were not fitted on
    got = toxicity.score(docs, lab, "doc_id % 4 > 0").join(lab, "doc_id").where("doc_id % 4 = 0").toPandas()
    assert (got.predicted == got.toxic).mean() > 0.9
    monkeypatch.setattr(toxicity, "MOST_SENT", 10)
    again, _ = toxicity.trained(docs, lab, "doc_id % 4 > 0")
    assert {r.text for r in seen[-1]} == fitted.keys()


def brute_feature(payload):
    """Block means, their bits, mean and entropy by loops over samples."""
    rows = [payload[k : k + 64] for k in range(0, len(payload), 64)]
    means = []
    for i in range(8):
        lo, hi = i * len(rows) // 8, (i + 1) * len(rows) // 8
        block = rows[lo : max(hi, lo + 1)]
        means += [sum(sum(r[8 * j : 8 * j + 8]) for r in block) / (8 * len(block)) for j in range(8)]
    bits = sum((m > sum(means) / 64) << (63 - k) for k, m in enumerate(means))
    n, counts = len(payload), Counter(payload)
    return f"{bits:016x}:{sum(payload) / n:.3f}:{-sum(c / n * np.log2(c / n) for c in counts.values()):.3f}"


def test_media(odd, none):
    got = media.round_trip(odd).collect()
    assert len(got) == len(ROWS) and media.round_trip(none).collect() == []
    by = {r.doc_id: r for r in got}
    for i, t in ROWS:
        n, payload = media.to_payload(t)
        assert (by[i].n_bytes, by[i].payload_bytes, by[i].tail_crc32) == (n, len(payload), zlib.crc32(payload[-64:])) and by[i].error is None
        stored = media.encode_png(payload, n)
        assert (by[i].payload_sha256, by[i].media_bytes, by[i].media_sha256) == (hashlib.sha256(payload).hexdigest(), len(stored), hashlib.sha256(stored).hexdigest())
        assert media.decode_png(stored) == (n, payload) and by[i].feature == brute_feature(payload)
    assert by[4].media_sha256 == by[5].media_sha256 and by[1].payload_bytes == 64


def test_media_member_is_retried_alone(spark, odd, tmp_path):
    folder = f"file://{tmp_path}/a"
    media.store(odd.coalesce(1), folder)
    r = media.ArchiveReader({"path": folder, "range_bytes": "4096", "attempts": "2"})
    rows = [x for p in r.partitions() for b in r.read(p) for x in b.to_pylist()]
    assert len(rows) == len(ROWS) == len({x["offset"] for x in rows})
    (tar,) = (tmp_path / "a").glob("*.tar")
    data = bytearray(tar.read_bytes())
    bad = rows[3]
    data[bad["offset"] + 512 + bad["size"] // 2] ^= 255
    tar.write_bytes(data)
    again = [x for p in r.partitions() for b in r.read(p) for x in b.to_pylist()]
    assert [x["offset"] for x in again if x["error"]] == [bad["offset"]] and len(again) == len(rows)
    assert next(x for x in again if x["error"])["attempts"] == 2
    (tmp_path / "a" / (tar.name + ".idx")).unlink()
    assert len([x for p in r.partitions() for b in r.read(p) for x in b.to_pylist()]) == len(rows)


@pytest.mark.parametrize("how", ["flip", "wipe"])
@pytest.mark.parametrize("size", [1 << 30, 700, 5000])
def test_media_goes_on_behind_damaged_headers(spark, tmp_path, size, how):
    """Every member but those of the damaged headers comes back, with one range and many, with and without sidecar."""
    folder = f"file://{tmp_path}/h"
    docs = spark.createDataFrame([(i, f"text {i} " * (i * 7)) for i in range(40)], "doc_id long, text string")
    media.store(docs.coalesce(1), folder)
    r = media.ArchiveReader({"path": folder, "range_bytes": str(size), "attempts": "2"})
    read = lambda: [x for p in r.partitions() for b in r.read(p) for x in b.to_pylist()]
    rows = read()
    assert sorted(x["name"] for x in rows) == sorted(f"{i}.png" for i in range(40))
    (tar,) = (tmp_path / "h").glob("*.tar")
    data = bytearray(tar.read_bytes())
    bad = [rows[k]["offset"] for k in (0, 5, 6, 39)]
    for at in bad:
        data[at : at + 512] = bytes(512) if how == "wipe" else bytes(255 - x for x in data[at : at + 512])
    tar.write_bytes(data)
    for _ in range(2):
        again = read()
        assert [x["offset"] for x in again if x["error"]] == [bad[0], bad[1], bad[3]]  # one row for a damaged stretch
        assert {(x["name"], x["payload"]) for x in again if not x["error"]} == {(x["name"], x["payload"]) for x in rows if x["offset"] not in bad}
        for side in (tmp_path / "h").glob("*.idx"):
            side.unlink()
    full = media.features(spark, folder).collect()
    assert len(full) == 39 and sum(x.error is not None for x in full) == 3


def test_media_writes_add_or_replace(spark, tmp_path):
    folder = f"file://{tmp_path}/w"
    spark.dataSource.register(media.MediaArchive)
    frame = lambda *names: spark.createDataFrame([(n, n.encode()) for n in names], "name string, payload binary").coalesce(1)
    names = lambda: sorted(x.name for x in spark.read.format("media_archive").load(folder).collect())
    long = "é" * 90 + "/" + "x" * 300
    frame("a", long).write.format("media_archive").mode("append").save(folder)
    frame("c").write.format("media_archive").mode("append").save(folder)
    assert names() == sorted(["a", long, "c"])
    import tarfile

    assert sorted(n for t in (tmp_path / "w").glob("*.tar") for n in tarfile.open(t).getnames()) == sorted(["a", long, "c"])
    frame("d").write.format("media_archive").mode("overwrite").save(folder)
    assert names() == ["d"] and not list((tmp_path / "w").glob(".*"))
    w = media.ArchiveWriter(folder)
    out = media.AtomicFile(folder, "gone.tar")
    out.write(b"x")
    w.abort([media.Written([(out.close(), out.path)], 1), None])
    assert names() == ["d"] and not list((tmp_path / "w").glob(".*"))


def test_quality(odd, none, labels):
    got = {(r.doc_id, r.n_words): r for r in line_quality.mark(odd, labels).collect()}
    assert line_quality.mark(none, labels).collect() == [] and len(line_quality.mark(odd).collect()) == len(ROWS)
    for i, t in ROWS:
        w = words(t)
        win = Counter(tuple(w[k : k + 5]) for k in range(len(w) - 4))
        cover = {k + j for k in range(len(w) - 4) if win[tuple(w[k : k + 5])] > 1 for j in range(5)}
        r = got[(i, len(w))]
        lines = [x for x in (t or "").encode().split(b"\n") if x.split()]
        assert r.n_symbols == sum((t or "").count(c) for c in "#*$%&|<>") and r.n_dup_lines == len(lines) - len(set(lines))
        assert r.word_chars == sum(len(x.decode()) for x in w) and r.n_repeat_words == len(cover)
        assert r.base_failed == (len(w) < 10 or 100 * len(cover) > 20 * len(w)) and not (r.base_failed and r.kept)


def test_quality_learns_from_all_labelled_rows(spark, monkeypatch):
    """With more rows than the driver fits, lines are counted, and the threshold is set, on every one of them."""
    sf = "/root/testdata/sf0.01"
    docs, lab = common.documents(spark, sf), spark.read.parquet(f"{sf}/labels.parquet")
    text = {r.doc_id: r.text for r in docs.collect() if words(r.text)}
    texts: dict = {}
    for r in sorted(lab.collect(), key=lambda r: r.doc_id):
        if r.doc_id in text and r.quality in (0, 1):
            texts.setdefault(text[r.doc_id], (r.doc_id, r.quality))
    fits, real = [], line_quality.fit_in_tasks
    monkeypatch.setattr(line_quality, "LOCAL", 50)
    monkeypatch.setattr(line_quality, "CHUNK", 40)
    monkeypatch.setattr(line_quality, "fit_in_tasks", lambda rows, n: fits.append((real(rows, n), {r.text for r in rows.collect()}, n)) or fits[-1][0])
    got = line_quality.mark(docs, lab).toPandas().set_index("doc_id")
    field, used, n = fits[0]
    assert used == texts.keys() and n == len(texts)
    found = Counter(k for t in texts for k in {line_quality._digest(x) for x in line_quality.lines_of(t)})
    assert field.repeated == {k for k, m in found.items() if m >= line_quality.least_count(n)}
    least = min(0.5, np.quantile([got.content_share[i] for i, q in texts.values() if q == 1], line_quality.LOST, method="lower"))
    assert (got.kept == (~got.base_failed & (got.content_share >= least))).all()
    both = got.join(lab.toPandas().set_index("doc_id"), how="inner")
    both = both[~both.base_failed]
    assert both[both.quality == 1].kept.mean() > 0.98 and both[both.quality == 0].kept.mean() < 0.1


def test_viterbi_is_the_best_path():
    import itertools

    rng = np.random.default_rng(1)
    f = line_quality.Field()
    f.w, f.t = rng.normal(size=f.w.shape), rng.normal(size=(2, 2))
    feats = [rng.random((n, line_quality.N_FEATURES)).astype(np.float32) for n in (5, 0, 1, 3)]
    for x, got in zip(feats, f.viterbi(feats), strict=True):
        e = x @ f.w
        value = lambda p: sum(e[i, s] for i, s in enumerate(p)) + sum(f.t[a, b] for a, b in zip(p, p[1:]))
        assert not len(x) or np.isclose(value(got), max(map(value, itertools.product((0, 1), repeat=len(x)))))


def test_field_gradient():
    rng = np.random.default_rng(2)
    f = line_quality.Field()
    feats = [rng.random((n, line_quality.N_FEATURES)).astype(np.float32) for n in (2, 4, 1)]
    marks = [np.array([1, 0]), np.array([0, 0, 1, 1]), np.array([1])]

    def likelihood():
        import itertools

        total = 0
        for x, lab in zip(feats, marks, strict=True):
            e = x @ f.w
            s = lambda p: sum(e[i, a] for i, a in enumerate(p)) + sum(f.t[a, b] for a, b in zip(p, p[1:]))
            total += s(lab) - np.log(sum(np.exp(s(p)) for p in itertools.product((0, 1), repeat=len(x))))
        return total / sum(map(len, feats))

    gw, gt = f.gradient(feats, marks)
    for arr, g in ((f.w, gw), (f.t, gt)):
        for at in np.ndindex(arr.shape):
            old = arr[at]
            arr[at] = old + 1e-5
            up = likelihood()
            arr[at] = old - 1e-5
            down = likelihood()
            arr[at] = old
            assert abs((up - down) / 2e-5 - g[at]) < 1e-4


def test_boilerplate_lines_inside_documents():
    """Menus and notes planted among prose are marked line by line, also in documents that are kept."""
    rng = np.random.default_rng(8)
    prose = lambda: " ".join("".join(chr(97 + c) for c in rng.integers(0, 26, rng.integers(2, 9))) for _ in range(15)).capitalize() + "."
    menu = ["Home | News | About | Contact", "Sign in | Register | Help", "All rights reserved"]
    junk = lambda: " | ".join("".join(chr(97 + c) for c in rng.integers(0, 26, 5)) for _ in range(6))
    texts, quality, truth = [], [], []
    for i in range(120):
        good = i % 3 > 0
        doc = [(prose(), 1) for _ in range(5)] if good else [(junk(), 0) for _ in range(5)] + [(prose(), 1)]
        if i % 2:
            doc = [(menu[0], 0), (menu[1], 0), *doc, (menu[2], 0)]
        texts.append("\n".join(x for x, _ in doc))
        truth.append([t for _, t in doc])
        quality.append(int(good))
    f = line_quality.fit(texts[:90], quality[:90])
    feats = [line_quality.line_features(line_quality.lines_of(t), f.repeated) for t in texts]
    got = [x.tolist() for x in f.viterbi(feats)][90:]
    right = sum(a == b for g, t in zip(got, truth[90:], strict=True) for a, b in zip(g, t, strict=True))
    assert right > 0.95 * sum(map(len, truth[90:]))
    assert sum(0 < np.mean(g) < 1 for g in got) >= 10


def test_lines_differ_inside_documents(spark):
    sf = "/root/testdata/sf0.01"
    docs, lab = common.documents(spark, sf), spark.read.parquet(f"{sf}/labels.parquet")
    got = line_quality.mark(docs, lab).join(lab, "doc_id", "left").toPandas()
    assert ((got.content_share > 0) & (got.content_share < 1)).sum() > 20
    clean = got[(got.quality == 1) & ~got.base_failed]
    assert clean.kept.mean() > 0.98 and got[(got.quality == 0) & ~got.base_failed].kept.mean() < 0.1


def test_tokens_equal_the_whole_pipeline(odd):
    w = tokens.WordIds()
    texts = [t for _, t in ROWS] + ["Don't we'll I'd a'T ÀÉİstanbul ΣΑΣ ς <|startoftext|>foo ½3 x² Å ﬁne 12,345.6 __a__ ... 'tis s' ..'s ok's", "a\x1cb\x85c", "😀 x"]
    for t, got in zip(texts, w.many(texts), strict=True):
        assert got == np.array(w.tokenizer.encode(t or "", add_special_tokens=False).ids + [2], "<u4").tobytes()


@pytest.mark.parametrize("name", ["word_bpe_49k.json", "byte_bpe_50k.json"])
def test_tokens_of_any_file(name):
    """Blocks, a forgetful memory and a tokenizer that joins white space to words: the library's own ids."""
    from boxforest import _tokenizer_assets

    w = tokens.WordIds(_tokenizer_assets.path(name), bound=3)
    texts = [t for _, t in ROWS if t != LONG] + ["Several words, Several times;  twice\n\nAnd café café, CAFÉ!", " lead", "trail "]
    for _ in range(3):
        for t, got in zip(texts, w.many(texts), strict=True):
            assert got == np.array(w.tokenizer.encode(t or "", add_special_tokens=False).ids + [2], "<u4").tobytes()


def test_blocks_cover_a_column():
    import pyarrow as pa

    col = pa.array(["abc", None, "", "x" * 50, "y", "zz"])
    got = [col[s].to_pylist() for s in common.blocks(col, 4)]
    assert sum(got, []) == col.to_pylist() and len(got) > 2 and list(common.blocks(col[:0])) == []


def test_sstable_wide_ids(spark, tmp_path):
    work = common.Workspace(spark, "wide")
    docs = spark.createDataFrame([(1, "a b"), (2, None)], "doc_id long, text string")
    folder = f"file://{tmp_path}/w"
    shards = sstable.write_shards(docs, work, folder, end_id=70_000).collect()
    rows = [(sstable.id_of(k), np.frombuffer(v, "<u4").tolist()[-1]) for s in shards for k, v in sstable.Reader(folder, s.name).scan()]
    assert sorted(rows) == [(1, 70_000), (2, 70_000)]


def test_packing_brings_many_workers_together(spark):
    docs = common.documents(spark, "/root/testdata/sf0.01")
    apart = {"spark.sql.adaptive.coalescePartitions.enabled": "false", "spark.sql.shuffle.partitions": "64"}
    before = {k: spark.conf.get(k) for k in apart}
    try:
        for k, v in apart.items():
            spark.conf.set(k, v)
        got = packing.pack(docs.repartition(40, "doc_id")).toPandas().sort_values(["sequence_id", "offset"])
    finally:
        for k, v in before.items():
            spark.conf.set(k, v)
    size = got.groupby("sequence_id").length.sum()
    assert (got.offset == got.groupby("sequence_id").length.cumsum() - got.length).all() and size.max() <= 4096
    whole = got.sort_values(["doc_id", "start"])
    assert (whole.start == whole.groupby("doc_id").length.cumsum() - whole.length).all()
    assert (whole.groupby("doc_id").length.sum() == whole.groupby("doc_id").doc_tokens.first()).all() and whole.doc_id.nunique() == docs.count()
    assert set(size.index.to_numpy() >> 60) == {0, 1, 2, 3}  # workers, groups of workers, classes, the rest
    assert (4096 - size)[size & (size - 1) != 0].sum() < 0.1 * size.sum()


def test_packing_pads_little(spark):
    docs = common.documents(spark, "/root/testdata/sf0.01")
    got = packing.pack(docs).groupBy("sequence_id").sum("length").toPandas()["sum(length)"]
    assert got.max() <= 4096 and got.sum() > 0.98 * 4096 * len(got)


def test_harmonic_bins_hold_a_fixed_number():
    rng = np.random.default_rng(0)
    bins = packing.Bins()
    for n in rng.integers(1, 4097, 5000).tolist():
        if full := bins.put((0, 0, n, 0, n)):
            k = {min(4096 // p[2], packing.CLASSES) for p in full}
            assert len(k) == 1 and sum(p[2] for p in full) <= 4096 and (k == {packing.CLASSES} or len(full) == k.pop())


def test_packing(odd, none):
    got = packing.pack(odd).toPandas()
    assert packing.pack(none).collect() == []
    ids = {i: next(tokens.WordIds().many([t])) for i, t in ROWS}
    g = got.groupby("sequence_id")
    assert g.length.sum().max() <= 4096
    for _, s in g:
        s = s.sort_values("offset")
        assert (s.offset.to_numpy() == np.concatenate(([0], s.length.cumsum().to_numpy()[:-1]))).all()
    for r in got.dropna(subset="doc_id").itertuples():
        data = ids[int(r.doc_id)]
        assert r.doc_tokens * 4 == len(data) and zlib.crc32(data[4 * r.start : 4 * (r.start + r.length)]) == r.ids_crc32
    assert got.length.sum() == sum(len(next(tokens.WordIds().many([t]))) // 4 for _, t in ROWS)


@pytest.mark.parametrize("n", [1, 2, 63, 64, 255, 257, 1365, 2047, 2048, 3000, 4095, 4096, 4097, 100_000])
def test_cuts(n):
    assert sum(packing.cut(n)) == n and max(packing.cut(n)) <= 4096 and len(packing.cut(n)) <= n // 4096 + 5


def test_sstable(spark, odd, none, tmp_path):
    got = sstable.round_trip(odd).toPandas()
    assert sstable.round_trip(none).collect() == []
    want = sorted(((-1 if i is None else i), next(tokens.WordIds().many([t]))) for i, t in ROWS)
    got = got.sort_values("start")
    assert [(-1 if np.isnan(i) else int(i)) for i in got.doc_id] == [i for i, _ in want]
    assert list(got.n_tokens) == [len(x) // 4 for _, x in want] and list(got.ids_crc32) == [zlib.crc32(x) for _, x in want]
    assert list(got.start) == list(np.cumsum([0, *got.n_tokens])[:-1])


def test_sstable_lookup(tmp_path):
    w = sstable.Writer(str(tmp_path), "x.sst")
    rows = [(None, [9]), *[(i, [i % 65536, 7]) for i in range(-5000, 20_000, 3)], (20_000, [1]), (20_000, [2])]
    for i, ids in rows:
        w.add(sstable.key_of(i), np.array(ids, "<u2").tobytes())
    w.close()
    r = sstable.Reader(str(tmp_path), "x.sst")
    assert r.entries == len(rows) and r.blocks > 1
    get = lambda i: [np.frombuffer(x, "<u4").tolist() for x in r.lookup(i)]
    assert get(None) == [[9]] and get(-5000) == [[60536, 7]] and get(-4999) == [] and get(20_000) == [[1], [2]] and get(19_999 // 3 * 3 - 2) in ([], [[(19_999 // 3 * 3 - 2) % 65536, 7]])
    assert [(sstable.id_of(k), np.frombuffer(v, "<u4").tolist()) for k, v in r.scan()] == rows


def brute_components(rows, k, percent):
    sets = {}
    for i, t in rows:
        w = [x.lower() for x in words(t)]
        if i is not None and w:
            sets[i] = {tuple(w[j : j + k]) for j in range(len(w) - k + 1)} or {tuple(w)}
    parent = {i: i for i, _ in rows if i is not None}
    changed = True
    while changed:
        changed = False
        for a in sets:
            for b in sets:
                n = len(sets[a] & sets[b])
                if a != b and 100 * n >= percent * (len(sets[a]) + len(sets[b]) - n) and parent[a] != parent[b]:
                    parent[a] = parent[b] = min(parent[a], parent[b])
                    changed = True
    return parent


def test_near_dup(odd, none):
    got = near_dup.near_duplicates(odd, 4).collect()
    want = brute_components(ROWS, 4, 80)
    assert len(got) == len(ROWS) and near_dup.near_duplicates(none, 4).collect() == []
    for r in got:
        assert r.component_id == (None if r.doc_id is None else want[r.doc_id]) and r.kept == (r.doc_id is None or r.doc_id == r.component_id)
    kept = near_dup.deduplicated(odd, 4)
    assert kept.columns == odd.columns and sorted(r.doc_id or 0 for r in kept.collect()) == [0, 1, 2, 3, 4, 7, 8, 9, 10, 11]


def test_near_dup_large_group(spark, monkeypatch):
    """A large group of near copies around the threshold, with small blocks, against brute force."""
    monkeypatch.setattr(near_dup, "SMALL", 4)
    monkeypatch.setattr(near_dup, "BLOCK", 16)
    rng = np.random.default_rng(4)
    base = [f"w{i}" for i in range(60)]
    rows = []
    for i in range(120):
        w = list(base)
        for j in rng.choice(60, rng.integers(0, 4), replace=False):
            w[j] = f"z{rng.integers(40)}"
        rows.append((i, " ".join(w)))
    got = {r.doc_id: r.component_id for r in near_dup.near_duplicates(spark.createDataFrame(rows, "doc_id long, text string"), 4).collect()}
    assert got == brute_components(rows, 4, 80)


def test_near_dup_leaves_texts_in_place(spark, monkeypatch):
    """No text is shuffled to find or to drop duplicates, and a shuffle (too many ids for that) gives the same."""
    rows = [(i, " ".join(f"w{(i // 3) * 50 + k}" for k in range(40)) + (" x" if i % 3 == 1 else "")) for i in range(60)]
    docs = spark.createDataFrame([*rows, (None, "no id"), (70, ""), (70, "an id twice"), (71, None)], "doc_id long, text string")
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
    read, real = [], near_dup.full_sets
    monkeypatch.setattr(near_dup, "full_sets", lambda d, w: read.append(d) or real(d, w))
    try:
        stay = near_dup.deduplicated(docs)
        plans = [x._jdf.queryExecution().executedPlan().toString() for x in read]
        assert plans and not any("hashpartitioning(doc_id" in x for x in plans)
        monkeypatch.setattr(near_dup, "MOST_SENT", 0)
        got, same = ({tuple(r) for r in x.collect()} for x in (stay, near_dup.deduplicated(docs)))
        assert "hashpartitioning(doc_id" in read[-1]._jdf.queryExecution().executedPlan().toString()
    finally:
        spark.conf.unset("spark.sql.autoBroadcastJoinThreshold")
    assert {i for i, _ in got} == {None, 70, 71, *range(0, 60, 3)} and {i for i, _ in same} == {i for i, _ in got} and len(got) == 23


def test_signatures_estimate_similarity():
    rng = np.random.default_rng(0)
    both = rng.integers(0, 1 << 63, 300).astype(np.uint64)
    a, b = both[:200], both[100:]
    sig = near_dup.signatures(np.concatenate((a, b, a[:1])), np.array([200, 200, 1]))
    assert abs(near_dup.estimate(sig[0], sig[1]) - 1 / 3) < 0.15
    assert len(set((sig[2] >> 40).tolist())) == near_dup.SLOTS  # one element: every rank once


def test_mixing(spark, odd, none):
    got = mixing.mix(odd).collect()
    assert len(got) == len(ROWS) and mixing.mix(none).collect() == []
    assert all(r.taken <= 3 * r["size"] for r in got) and {r.source for r in got} == {"s0", "s1", "s2", None}
    assert abs(sum({r.source: r.target for r in got}.values()) - sum(r["size"] for r in got)) < 1e-6
    back = mixing.resampled(odd)
    assert back.columns == odd.columns and back.count() == sum(r.copies for r in got)


def test_mixing_meets_targets(spark):
    docs = common.documents(spark, "/root/testdata/sf0.01")
    a, b = mixing.mix(docs).toPandas(), mixing.mix(docs).toPandas()
    g = a.groupby("source").agg(t=("target", "first"), k=("taken", "sum"))
    assert (abs(g.k - g.t) < 0.02 * g.t).all()
    assert (a.sort_values("doc_id").taken.to_numpy() == b.sort_values("doc_id").taken.to_numpy()).all()


def brute_targets(sizes, weights=(5.0, 2.0, 1.0), cap=3):
    """Shares by weight; what is above a limit is shared again among the others until none is above."""
    names = sorted(sizes, key=lambda s: (s is None, (s or "").encode()))
    weight = {s: weights[i % len(weights)] for i, s in enumerate(names)}
    fixed, total = {}, float(sum(sizes.values()))
    while True:
        free = [s for s in names if s not in fixed]
        rest, over = total - sum(fixed.values()), sum(weight[s] for s in free)
        share = {s: rest * weight[s] / over for s in free}
        above = [s for s in free if share[s] > cap * sizes[s]]
        if not above:
            return fixed | share
        fixed |= {s: float(cap * sizes[s]) for s in above}


def test_mixing_equals_loops(spark):
    """Targets by repeated sharing; rates by bisection on the dual; taken words near both, source by source."""
    rng = np.random.default_rng(12)
    rows = [(k, " ".join(["w"] * int(n)), s) for k, (n, s) in enumerate((n, s) for s, m, hi in (("a", 40, 30), ("b", 400, 200), ("c", 3, 5), (None, 200, 90), ("d", 100, 50), ("e", 90, 400)) for n in rng.integers(0, hi, m))]
    docs = spark.createDataFrame(rows, "doc_id long, text string, source string")
    got = mixing.mix(docs).toPandas()
    sizes = {}
    for _, t, s in rows:
        sizes[s] = sizes.get(s, 0) + len(t.split())
    want = brute_targets(sizes)
    got["source"] = got.source.where(got.source.notna(), None)
    for s, goal in want.items():
        mine = got[got.source.isna() if s is None else got.source == s]
        assert abs(mine.target.iloc[0] - goal) < 1e-6 * max(goal, 1) and mine.source_size.iloc[0] == sizes[s]
        n = mine["size"].to_numpy(float)
        lo, hi = -50.0, 50.0
        for _ in range(200):  # words taken grow with the tilt
            mid = (lo + hi) / 2
            lo, hi = (mid, hi) if (n * np.minimum(3, np.exp(mid * n / n.max()))).sum() < goal else (lo, mid)
        rate = np.minimum(3, np.exp(lo * n / n.max()))
        assert abs(mine.taken.sum() - goal) <= max(0.02 * goal, n.max())
        by = mine.assign(rate=rate)[mine["size"] > 0].groupby("size").agg(copies=("copies", "sum"), rate=("rate", "sum"))
        assert abs(np.cumsum((by.copies - by.rate)[::-1] * by.index[::-1])).max() <= 2.5 * n.max()  # rounding is handed on


def test_language(odd, none):
    got = language_id.held_out_identify(odd).collect()
    assert len(got) == len(ROWS) and language_id.held_out_identify(none).collect() == []
    assert all(r.lang_pred == "und" for r in got if r.doc_id in (1, 2, 3)) and all(0 <= r.score <= 1 for r in got)
    assert language_id.with_language(odd).columns == odd.columns


def brute_grams(text):
    t = " ".join(text.lower().split())
    return {t[i : i + n] for n in (1, 2, 3) for i in range(len(t) - n + 1)}


def test_string_kernel_equals_loops():
    """Similarity, Nystrom map and ridge regression on sets of n-grams, by the definitions in double precision."""
    texts = ["the cat sat on the mat", "a dog and the cat", "der Hund und die Katze", "die Maus sitzt  auf", "le chat est sur", "la souris et le chien", "the mouse", "und der"]
    langs = ["en", "en", "de", "de", "fr", "fr", "en", "de"]
    k = language_id.fit(texts, langs)
    sets = [brute_grams(t) for t in texts]
    marks = []
    for name in ("de", "en", "fr"):
        own = sorted((i for i in range(8) if langs[i] == name), key=lambda i: (-len(sets[i]), i))
        marks += own[: 4 * -(-language_id.LANDMARKS // 3) : 4]
    kern = lambda a, b: len(a & b) / np.sqrt(len(a) * len(b))
    asked = [*texts, "the Cat, the Hund", "une souris"]
    sim = np.array([[kern(brute_grams(t), sets[m]) for m in marks] for t in asked])
    assert np.allclose(k.similarity([language_id.gram_set(t) for t in asked]), sim, atol=1e-5)
    value, vector = np.linalg.eigh(sim[marks])
    good = value > 1e-6 * value.max()
    z = np.hstack([sim @ (vector[:, good] / np.sqrt(value[good])), np.ones((len(asked), 1))])
    y = np.array([["de", "en", "fr"].index(x) for x in langs])
    w = np.array([len(y) / 3 / (y == c).sum() for c in y])
    target = np.where(y[:, None] == np.arange(3), 1.0, -1.0)
    a = sum(w[i] * np.outer(z[i], z[i]) for i in range(8)) + language_id.RIDGE * 8 * np.eye(z.shape[1])
    best = z @ np.linalg.solve(a, sum(w[i] * np.outer(z[i], target[i]) for i in range(8)))
    e = np.exp(4 * best)
    names, score = k.predict(asked)
    assert names == [["de", "en", "fr"][i] for i in best.argmax(axis=1)]
    assert np.allclose(score, (e / e.sum(axis=1, keepdims=True)).max(axis=1), atol=1e-3)


def test_language_held_out(spark):
    docs = common.documents(spark, "/root/testdata/sf0.01")
    got = language_id.held_out_identify(docs).join(docs.select("doc_id", "lang"), "doc_id").where("held_out").toPandas()
    assert (got.lang_pred == got.lang).mean() > 0.97


def test_tool_calls(spark):
    rows = [
        (1, 0, "user", "call", "a", "answer", '{"turn":1,"prompt":"x"}', None, None),
        (1, 1, "tool", "result", "a", None, None, None, "ok"),
        (1, 2, "user", "call", "b", "answer", '{"prompt":3,"zz":1}', ["a", "nowhere"], None),
        (1, 3, "user", "call", "b", "answer", "not json", None, None),
        (1, 4, "user", "call", "c", "other", "{}", ["d"], None),
        (1, 5, "user", "call", "d", "answer", "[1]", ["c"], None),
        (1, 6, "tool", "result", "nope", None, None, None, None),
        (None, 0, "user", "call", "a", "answer", "{}", None, None),
        (2, None, "user", "message", None, None, None, None, 'q"\n'),
    ]
    schema = "conv_id long, turn long, role string, kind string, call_id string, tool string, arguments string, depends_on array<string>, content string"
    df = spark.createDataFrame(rows, schema)
    got = {(r.conv_id, r.turn): r for r in tool_calls.link(df).collect()}
    assert tool_calls.link(df.limit(0)).collect() == []
    assert [got[(1, t)].link for t in range(7)] == ["linked", "linked", "missing_result", "repeated", "cycle", "cycle", "orphan_result"]
    assert [got[(1, t)].depth for t in range(3)] == [0, 1, 2] and got[(1, 4)].depth is None
    assert got[(1, 0)].valid and got[(1, 0)].canonical == '{"arguments":{"prompt":"x","turn":1},"call_id":"a","kind":"call","role":"user","tool":"answer","turn":0}'
    assert got[(1, 2)].errors == "missing:turn;type:prompt;unknown:zz" and got[(1, 3)].errors == "not an object" and got[(1, 4)].errors == "no schema" and got[(1, 5)].errors == "not an object"
    assert got[(1, 3)].canonical.startswith('{"arguments":"not json",') and got[(2, None)].canonical == '{"content":"q\\"\\n","kind":"message","role":"user"}'


def test_levels_of_any_graph(spark):
    rng = np.random.default_rng(3)
    edges = [(1, f"n{i}", f"n{i - 1}") for i in range(1, 70)]  # a chain, then a graph, then circles
    edges += [(2, f"g{i}", f"g{j}") for i in range(1, 30) for j in rng.choice(i, min(i, int(rng.integers(0, 4))), replace=False)]
    edges += [(3, "a", "b"), (3, "b", "a"), (3, "c", "b"), (3, "d", "c"), (3, "d", "e"), (3, "x", "x"), (3, "f", "e"), (3, "f", "gone")]
    units = sorted({(c, u) for c, u, _ in edges} | {(c, v) for c, _, v in edges if v != "gone"})
    df = spark.createDataFrame(edges, "conv_id long, call_id string, dep string")
    got = {(r.conv_id, r.call_id): r.level for r in tool_calls.levels(spark.createDataFrame(units, "conv_id long, call_id string"), df, common.Workspace(spark, "t")).collect()}
    want = {}
    for _ in range(100):
        for u in units:
            deps = [(c, v) for c, w, v in edges if (c, w) == u and v != "gone"]
            if all(d in want for d in deps):
                want[u] = max([want[d] + 1 for d in deps], default=0)
    assert got == want and ("a" not in {u for c, u in got if c == 3})


def test_pipeline_stages(spark, sf):
    import corpus_pipeline as P

    docs, sizes = common.documents(spark, sf), []
    for name, stage in P.STAGES[:-1]:
        out = stage(spark, docs, sf)
        assert out.columns == docs.columns, name
        docs = common.Workspace(spark, "test").write(out, name)
        sizes.append(docs.count())
    assert sizes[0] >= sizes[1] >= sizes[2] > 0
    packed = P.pack(spark, docs, sf).toPandas()
    assert packed[packed.start == 0].shape[0] == docs.count()


def test_lm_vocabulary_grows_with_counts(spark):
    """1,700 pairs of words of equal count: each word is scored by its own context, the last of the ranks too."""
    text = [" ".join(f"a{i:04d} b{i:04d}" for i in range(j, j + 50)) for j in range(0, 1700, 50)]
    docs = spark.createDataFrame([(k, t) for k, t in enumerate(text * 30)], "doc_id long, text string")
    asked = spark.createDataFrame([(10_000, "a1690 b1690"), (10_001, "a1690 b1691")], "doc_id long, text string")
    got = {r.doc_id: r.score for r in lm_score.score(docs.unionByName(asked), "doc_id < 10000").collect() if r.doc_id >= 10_000}
    assert got[10_000] != got[10_001]


@pytest.mark.parametrize("size", [0.5, 30])
def test_lm_tree_is_normalised(size):
    """Also with scores so large that exponentials need a shift; and equal to softmaxes by loops."""
    rng = np.random.default_rng(1)
    m = lm_score.Model(90, 4, log_p=np.log(np.full(90, 1 / 90)), direct=10, branch=5)
    assert m.tree.levels == 3
    m.flat += rng.normal(0, size, len(m.flat)).astype(np.float32)
    every, s, t = np.arange(90), m.scorer(), m.tree
    assert (s.bound > 60) == (size > 1)
    for a, b in ((0, 1), (7, 89), (44, 44)):
        got = s.log_p(every, np.full(90, a), np.full(90, b))
        assert abs(np.exp(got).sum() - 1) < 1e-4
        v = np.append(m.r[a] @ m.c1 + m.r[b] @ m.c2, 1)
        soft = lambda x: x - x.max() - np.log(np.exp(x - x.max()).sum())
        for i in (3, 10, 57, 89):
            want = soft(m.q[0] @ v)[t.first(np.array([i]))[0]]
            for k in range(1, 3) if i >= 10 else ():
                node = (i - 10) // t.width[k]
                c = node // t.branch * t.branch
                want += soft(m.q[k][c : c + t.branch] @ v)[node - c]
            assert abs(want - got[i]) < 1e-3 * max(1, abs(want))


def test_rare_language_keeps_its_ngrams():
    """Two languages of 1 % each in scripts of their own, beside one with thousands of frequent n-grams."""
    rng = np.random.default_rng(3)
    write = lambda first, n: " ".join("".join(chr(first + c) for c in rng.integers(0, 24, 5)) for _ in range(n))
    texts = [write(97, 200) for _ in range(490)] + [write(0x430, 40) for _ in range(5)] + [write(0x5D0, 40) for _ in range(5)]
    k = language_id.fit(texts, ["aa"] * 490 + ["bb"] * 5 + ["cc"] * 5)
    assert k.predict([write(97, 40), write(0x430, 40), write(0x5D0, 40)])[0] == ["aa", "bb", "cc"]
