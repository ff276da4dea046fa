import random
import zlib
from collections import Counter, defaultdict

import numpy as np
import pytest

from viewgap.llm import mixing, packing

_tokenizer_assets = pytest.importorskip("viewgap._tokenizer_assets")
PATH = _tokenizer_assets.path("word_bpe_49k.json")
SCHEMA = "doc_id long, text string, source string, copies int, open double, rows long"


def frame(spark, rows):
    return spark.createDataFrame([(i, t, s, 1, 0.5, 2) for i, t, s in rows], SCHEMA)


def filled(sizes, weights, share, cap):
    """Water filling by repetition: excess over a cap is shared among the others."""
    total = sum(sizes) * share / 100
    target, open_ = [0.0] * len(sizes), set(range(len(sizes)))
    while True:
        left = total - sum(cap * sizes[k] for k in range(len(sizes)) if k not in open_)
        w = sum(weights[k] for k in open_)
        over = {k for k in open_ if left * weights[k] / w > cap * sizes[k]} if open_ else set()
        if not over:
            for k in range(len(sizes)):
                target[k] = left * weights[k] / w if k in open_ else float(cap * sizes[k])
            return target
        open_ -= over


@pytest.mark.parametrize("seed", range(6))
def test_targets_fill_like_water(spark, seed):
    rng = random.Random(seed)
    names = sorted(rng.sample("abcdefghijklmnopÄ", rng.choice([1, 2, 5, 9]))) + [None]
    sizes = [rng.choice([0, 1, 10, 500, 10_000]) + rng.randrange(5) for _ in names]
    got = {r.source: r.target for r in mixing.targets(spark.createDataFrame(list(zip(names, sizes)), "source string, source_size long")).collect()}
    weights = [mixing.WEIGHTS[k % 3] for k in range(len(names))]
    wanted = filled(sizes, weights, 150, 2)
    assert all(got[n] == pytest.approx(t) for n, t in zip(names, wanted))


def test_pivot_keeps_the_weighted_sum():
    rng = np.random.default_rng(0)
    for n in (0, 1, 2, 50, 2000):
        ids, mass = np.arange(n), rng.integers(1, 500, n).astype(float)
        p = np.full(n, 0.37)
        gain, rest = mixing.pivot(ids, mass, p, 5)
        assert (rest > 0).sum() <= 1 and set(gain) <= {0, 1}
        assert (mass * (gain + rest)).sum() == pytest.approx((mass * p).sum())


def test_pivot_is_fair():
    taken = np.zeros(6)
    mass, p = np.array([5.0, 1, 9, 2, 4, 3]), np.full(6, 0.4)
    for seed in range(4000):
        gain, rest = mixing.pivot(np.arange(6), mass, p, seed)
        taken += gain + rest
    assert np.abs(taken / 4000 - 0.4).max() < 0.04


@pytest.mark.parametrize("chunk", [5, 1000])
def test_mix_meets_targets(spark, monkeypatch, chunk):
    monkeypatch.setattr(mixing, "CHUNK", chunk)
    monkeypatch.setattr(mixing, "FAN_IN", 4)
    rng = random.Random(1)
    rows = [(i, " ".join("w" for _ in range(rng.randrange(0, 60))), rng.choice(["a", "b", "b", "b", "c", None])) for i in range(400)]
    rows += [(7, "same row", "a"), (7, "same row", "a"), (None, "no id", "b"), (900, None, "c")]
    one = mixing.mix(frame(spark, rows)).collect()
    two = mixing.mix(frame(spark, rows).repartition(3)).collect()
    key = lambda r: (str(r.doc_id), str(r.source), r.size)
    assert {key(r): r.copies for r in one} == {key(r): r.copies for r in two}
    assert sum(r.rows for r in one) == len(rows)
    taken, target, largest = defaultdict(int), {}, defaultdict(int)
    for r in one:
        assert 0 <= r.copies <= 2
        taken[r.source] += r.size * r.copies * r.rows
        target[r.source] = r.target
        largest[r.source] = max(largest[r.source], r.size * r.rows)
    assert all(abs(taken[s] - t) <= largest[s] for s, t in target.items())
    mixed = Counter((r.doc_id, r.text, r.source) for r in mixing.mixed(frame(spark, rows)).collect())
    copies = {(r.doc_id, r.source, r.size): r.copies for r in one}
    wanted = Counter()
    for i, t, s in rows:
        wanted[(i, t, s)] += copies[(i, s, len((t or "").split()))]
    assert mixed == +wanted
    assert mixing.mixed(frame(spark, rows)).columns == SCHEMA.replace(" long", "").replace(" string", "").replace(" int", "").replace(" double", "").split(", ")


def test_mix_edges(spark):
    assert mixing.mix(frame(spark, [])).count() == 0 and mixing.mixed(frame(spark, [])).count() == 0
    got = mixing.mix(frame(spark, [(1, "", "a"), (2, None, "a")])).collect()
    assert [(r.size, r.copies) for r in got] == [(0, 0)] * 2


TEXTS = ["", "It's I'll don't 'tis x's", "A1b2 3.4", "naïve ÿ × ÷ ß ẞ ½", "日本語 テスト", "<|endoftext|> hi", "tabs\t\x0b\x1c end", "word " * 5000, "!!'ll ''re", "ÀÉÎ õü", "İstanbul ΣΑΣ"]


def test_encoder_agrees_with_the_tokenizer():
    encode = packing.WordEncoder(PATH)
    for text in TEXTS * 2:
        wanted = np.array(encode.whole.encode(text, add_special_tokens=False).ids, "<u4").tobytes()
        assert encode(text) == wanted


@pytest.mark.parametrize("seed", range(8))
def test_plan_packs_all_and_tightly(seed):
    rng = random.Random(seed)
    cap = rng.choice([7, 50, 2048])
    lengths = [rng.randint(1, cap) for _ in range(rng.choice([0, 1, 30, 3000]))]
    patterns = packing.plan(dict(Counter(lengths)), cap)
    packed = Counter()
    for p in patterns:
        assert p.bins > 0 and sum(k * n for k, n in p.used.items()) <= cap
        for k, n in p.used.items():
            packed[k] += n * p.bins
    assert packed == Counter(lengths)
    bins = sum(p.bins for p in patterns)
    assert -(-sum(lengths) // cap) <= bins <= packing.first_fit_decreasing_bins(lengths, cap) + 1


def test_two_fit_replaces_the_smallest():
    # greedy takes 6 and 3 and leaves 1; the 3 gives way to two 2s
    assert packing.plan({6: 1, 3: 1, 2: 2}, 10)[0].used == {6: 1, 2: 2}
    with pytest.raises(ValueError):
        packing.plan({11: 1}, 10)


def test_packed_documents_come_back(spark, monkeypatch):
    monkeypatch.setattr(packing, "CHUNK", 7)
    rows = [(i, t, "s") for i, t in enumerate(TEXTS)] + [(50, None, "s"), (0, "", "s"), (None, "no id", "s")]
    cap = 64
    got = packing.pack_documents(frame(spark, rows), PATH, cap).collect()
    encode = packing.WordEncoder(PATH)
    wanted = Counter()
    for i, t, _ in rows:
        ids = encode.whole.encode(t or "", add_special_tokens=False).ids + [0]
        for k, at in enumerate(range(0, len(ids), cap)):
            part = ids[at : at + cap]
            wanted[(i, k, at, len(part), zlib.crc32(np.array(part, "<u4").tobytes()))] += 1
    assert Counter((r.doc_id, r.piece, r.start, r.length, r.ids_crc32) for r in got) == wanted
    bins = defaultdict(list)
    for r in got:
        bins[r.sequence_id].append((r.offset, r.length))
    for parts in bins.values():
        end = 0
        for offset, length in sorted(parts):
            assert offset == end
            end += length
        assert end <= cap
    assert len(bins) <= packing.first_fit_decreasing_bins([r.length for r in got], cap) + 1
    assert packing.pack_documents(frame(spark, []), PATH, cap).count() == 0
