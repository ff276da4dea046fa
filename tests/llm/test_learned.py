import re
import zlib

import numpy as np
import pyarrow as pa
import pytest

from viewgap.llm import quality_cnn, sampling, toxicity

SF = "/root/testdata/sf0.01"


def test_network_gradients():
    shape = quality_cnn.Shape(embed=3, width=4, stride=2, filters=5, hidden=4, chunk=24, hop=16)
    net = quality_cnn.ByteNet(shape, 1)
    net.p = {k: v.astype(np.float64) for k, v in net.p.items()}
    texts = [b"", b"ab", b"some longer text that spans chunks and more of them", "é ü \n end".encode()]
    data = np.frombuffer(b"".join(texts), np.uint8)
    offsets = np.concatenate([[0], np.cumsum([len(t) for t in texts])])
    y = np.array([0.0, 1.0, 1.0, 0.0])
    loss, grads = net.gradients(data, offsets, y)
    rng = np.random.default_rng(0)
    for name, value in net.p.items():
        for _ in range(4):
            at = tuple(rng.integers(0, n) for n in value.shape)
            if name == "embed":
                at = (int(rng.choice(np.append(data, 256))), at[1])
            before, eps, ends = value[at], 1e-5, []
            for sign in (1, -1):
                value[at] = before + sign * eps
                ends.append(net.gradients(data, offsets, y)[0])
            value[at] = before
            assert grads[name][at] == pytest.approx((ends[0] - ends[1]) / (2 * eps), abs=2e-5), name


def test_chunks_cover_whole_texts():
    shape = quality_cnn.Shape()
    for n in (0, 1, 7, 8, 511, 512, 513, 960, 5000):
        at, chunk, doc = quality_cnn.layout(np.array([0, n]), shape)
        covered = {p for a in at.tolist() for p in range(a, a + shape.width)}
        assert set(range(n)) <= covered and chunk.max() == len(doc) - 1
        assert len(doc) == max(1, -(-max(n - 64, 1) // 448))


def plain_forward(net, text):
    """The network's pass over one text, window by window and number by number."""
    s, p = net.shape, {k: v.astype(np.float64) for k, v in net.p.items()}
    raw = list((text or "").encode())
    pooled, start = [], 0
    while True:
        part = raw[start : start + s.chunk]
        best, at = np.full(s.filters, -np.inf), 0
        while True:
            # windows may reach beyond the chunk, but not beyond the text
            window = [raw[start + at + k] if start + at + k < len(raw) else 256 for k in range(s.width)]
            x = np.concatenate([p["embed"][b] for b in window])
            best = np.maximum(best, np.maximum(sum(x[k] * p["filter"][k] for k in range(len(x))) + p["filter_b"], 0))
            if at + s.width >= len(part):
                break
            at += s.stride
        pooled.append(best)
        if start + s.chunk >= len(raw):
            break
        start += s.hop
    feats = np.concatenate([np.mean(pooled, axis=0), np.max(pooled, axis=0)])
    h = np.tanh(feats @ p["hidden"] + p["hidden_b"])
    return 1 / (1 + np.exp(-(h @ p["out"] + p["out_b"][0] + net.shift)))


def test_scores_like_a_plain_forward_pass(spark):
    docs = spark.read.parquet("/root/testdata/sf0.001/documents.parquet")
    net = quality_cnn.train(docs, spark.read.parquet("/root/testdata/sf0.001/labels.parquet"))
    texts = [r.text for r in docs.collect() if len(r.text or "") < 3000] + ["", None, "é", "x" * 511, "y" * 512, "z" * 513, "w" * 961]
    got = net.scores(pa.array(texts, pa.string()))
    assert len(texts) > 60
    assert got == pytest.approx([plain_forward(net, t) for t in texts], abs=2e-5)


def plain_hash(raw, seed=17):
    """The word hash, a byte at a time."""
    mask = (1 << 64) - 1

    def mix(x):
        x = ((x ^ (x >> 30)) * 0xBF58476D1CE4E5B9) & mask
        x = ((x ^ (x >> 27)) * 0x94D049BB133111EB) & mask
        return x ^ (x >> 31)

    h = sum(mix(((b + 32 if 65 <= b <= 90 else b) * 0x9E3779B97F4A7C15 + seed + 1) & mask) * pow(0xD6E8FEB86659FD93, k, 1 << 64) for k, b in enumerate(raw)) & mask
    return mix((h + len(raw) * 0xC2B2AE3D27D4EB4F) & mask)


def plain_features(text, bits):
    """Slots of words, stems, neighbours and pairs with a word between them, from plain integers."""
    mask = (1 << 64) - 1

    def mix(x):
        x = ((x ^ (x >> 30)) * 0xBF58476D1CE4E5B9) & mask
        x = ((x ^ (x >> 27)) * 0x94D049BB133111EB) & mask
        return x ^ (x >> 31)

    words = re.findall(rb"[A-Za-z\x80-\xff]+", (text or "").encode())
    whole = [plain_hash(w) for w in words]
    out = whole + [plain_hash(w[:n]) for n in toxicity.STEMS for w in words]
    out += [mix((a * 3 + (b ^ 0x9E3779B97F4A7C15)) & mask) for a, b in zip(whole, whole[1:])]
    out += [mix((a * 5 + (b ^ 0xC2B2AE3D27D4EB4F)) & mask) for a, b in zip(whole, whole[2:])]
    return {x >> (64 - bits) for x in out}


def plain_ftrl(rows, y, how):
    """The learner with dictionaries, one coordinate at a time."""
    z, n = {}, {}

    def weight(k):
        if abs(z.get(k, 0.0)) <= how.l1:
            return 0.0
        return -(z[k] - np.sign(z[k]) * how.l1) / ((how.beta + n[k] ** 0.5) / how.alpha + how.l2)

    rng = np.random.default_rng(how.seed)
    for _ in range(how.epochs):
        for i in rng.permutation(len(rows)).tolist():
            keys = [*sorted(rows[i]), "bias"]
            w = {k: weight(k) for k in keys}
            g = 1 / (1 + np.exp(-sum(w.values()))) - y[i]
            for k in keys:
                before = n.get(k, 0.0)
                z[k] = z.get(k, 0.0) + g - ((before + g * g) ** 0.5 - before**0.5) / how.alpha * w[k]
                n[k] = before + g * g
    return {k: weight(k) for k in z if weight(k)}


def test_toxicity_like_plain_features_and_updates(spark):
    docs = spark.read.parquet("/root/testdata/sf0.001/documents.parquet").collect()
    texts = [r.text for r in docs if len(r.text or "") < 4000][:60] + ["", None, "A", "Ünïcode wörds", "one two"]
    how = toxicity.Fit(bits=14, l1=0.5, epochs=3)
    column = pa.array(texts, pa.string())
    made = [np.unique(toxicity.features(h, how.bits)) for _, h in toxicity._documents(column)]
    plain = [plain_features(t, how.bits) for t in texts]
    assert [set(m.tolist()) for m in made] == plain
    y = np.array([k % 3 == 0 for k in range(len(texts))], dtype=float)
    model, weights = toxicity.ftrl(made, y, how), plain_ftrl(plain, y, how)
    assert set(model.slots.tolist()) == set(weights) - {"bias"}
    assert model.weights == pytest.approx([weights[k] for k in model.slots.tolist()], abs=1e-5)
    score = [1 / (1 + np.exp(-(sum(weights.get(k, 0.0) for k in f) + weights.get("bias", 0.0)))) for f in plain]
    assert model.scores(column) == pytest.approx(score, abs=1e-5)


def test_the_sample_is_bounded_in_bytes(spark):
    docs = spark.createDataFrame([(i, "x" * 100) for i in range(50)] + [(3, "other")], "doc_id long, text string")
    sample = spark.createDataFrame([(i, i % 2) for i in range(50)], "doc_id long, y int")
    got = sampling.one_text_each(docs, sample, 1000, 2000).collect()
    assert 19 <= len(got) <= 20 and len({r.doc_id for r in got}) == len(got)
    assert sampling.one_text_each(docs, sample, 50, 2000).count() == 1


def test_score_does_not_depend_on_neighbours():
    net = quality_cnn.ByteNet(quality_cnn.Shape(), 2)
    texts = ["", "a", "x" * 2000, "hello world " * 90, None]
    together = net.scores(pa.array(texts, pa.string()))
    alone = [net.scores(pa.array([t], pa.string()))[0] for t in texts]
    assert together == pytest.approx(alone, abs=1e-6) and together[0] == together[4]


def frames(spark):
    return spark.read.parquet(f"{SF}/documents.parquet"), spark.read.parquet(f"{SF}/labels.parquet")


def held_out_accuracy(got, labels, column):
    y = {r.doc_id: r[column] for r in labels.collect()}
    rows = [r for r in got if r.held_out and r.doc_id in y]
    assert len(rows) > 50
    return np.mean([r.predicted == y[r.doc_id] for r in rows])


def test_quality_on_held_out_labels(spark):
    docs, labels = frames(spark)
    got = quality_cnn.classify(docs, labels).collect()
    assert len(got) == docs.count()
    assert all(r.held_out == (zlib.crc32(str(r.doc_id).encode()) % 3 == 1) for r in got)
    assert all(0 <= r.score <= 1 and r.predicted == (r.score >= 0.5) for r in got)
    assert held_out_accuracy(got, labels, "quality") > 0.9
    kept = quality_cnn.keep_good(docs.withColumnRenamed("n_chars", "score"), labels)
    assert kept.columns == ["doc_id", "text", "lang", "source", "score"] and 0.8 < kept.count() / docs.count() < 0.95


def test_toxicity_on_held_out_labels(spark):
    docs, labels = frames(spark)
    got = toxicity.classify(docs, labels).collect()
    assert len(got) == docs.count() and all(r.held_out == (zlib.crc32(str(r.doc_id).encode()) % 4 == 2) for r in got)
    assert held_out_accuracy(got, labels, "toxic") > 0.9


@pytest.mark.parametrize("module", [quality_cnn, toxicity])
def test_learned_edges(spark, module):
    docs = spark.createDataFrame([(1, "a"), (2, None), (None, ""), (1, "a")], "doc_id long, text string")
    none = spark.createDataFrame([], "doc_id long, quality int, toxic int")
    got = module.classify(docs, none).collect()
    assert len(got) == 4 and len({r.score for r in got}) == 1
    few = spark.createDataFrame([(1, 1, 1), (1, 0, 0), (2, 0, 0), (None, 1, 1), (3, None, None)], "doc_id long, quality int, toxic int")
    assert len(module.classify(docs, few).collect()) == 4
    assert module.classify(docs.limit(0), none).count() == 0


def test_labels_of_the_held_out_fold_are_not_used(spark):
    labels = spark.createDataFrame([(i, i % 2, i % 2) for i in range(60)], "doc_id long, quality int, toxic int")
    ids = {r.doc_id for r in sampling.usable(labels, "quality", 3, 1).collect()}
    assert ids == {i for i in range(60) if zlib.crc32(str(i).encode()) % 3 != 1}
    assert sampling.chosen(sampling.usable(labels, "quality", 3, 1), {0: 3, 1: 4}).count() == 7


def test_ftrl_is_sparse_and_learns():
    rng = np.random.default_rng(0)
    y = rng.integers(0, 2, 400).astype(float)
    rows = [np.unique(np.append(rng.integers(100, 5000, 30), 7 if v else 8)) for v in y]
    model = toxicity.ftrl(rows, y, toxicity.Fit(bits=13, l1=2.0))
    table = model.table()
    assert table[7] > 0.5 > -0.5 > table[8] and len(model.slots) < 500


def test_toxic_features_ignore_case_and_marks():
    column = pa.array(["You SCUM!!", "you scum", None, ""], pa.string())
    docs = [np.unique(toxicity.features(h, 16)).tolist() for _, h in toxicity._documents(column)]
    assert docs[0] == docs[1] and docs[2] == docs[3] == []
