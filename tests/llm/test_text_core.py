import hashlib
import random
import re

import numpy as np
import pyarrow as pa
import pytest

from viewgap.llm.mph import PerfectHash
from viewgap.llm.signature_tree import Forest, least_overlap
from viewgap.llm.substring_dedup import repeats
from viewgap.llm.textbytes import NONLETTER, SPACE, roll_hashes, text_chunks, word_counts, word_hashes, word_spans

WORDS = re.compile(r"[^\x20\x09-\x0D]+")
TEXTS = ["", None, "one", " two  words ", "é x\ty\x0bz\x0c", "a\x1cb c d", "Ab aB AB", "x" * 70_000, "\n\n", "last one here"]


def spans(texts, most=1 << 21):
    out = []
    for row, end, data, offsets in text_chunks(pa.array(texts, pa.string()), most):
        starts, ends, first = word_spans(data, offsets)
        raw = data.tobytes()
        for k in range(end - row):
            out.append([raw[s:e].decode() for s, e in zip(starts[first[k] : first[k + 1]], ends[first[k] : first[k + 1]], strict=True)])
    return out


@pytest.mark.parametrize("most", [1, 10, 1 << 21])
def test_words_of_whole_texts(most):
    assert spans(TEXTS, most) == [WORDS.findall(t or "") for t in TEXTS]
    assert word_counts(pa.array(TEXTS, pa.string())).tolist() == [len(WORDS.findall(t or "")) for t in TEXTS]


def test_sliced_columns_keep_their_rows():
    column = pa.array(TEXTS, pa.string()).slice(2, 5)
    assert word_counts(column).tolist() == [len(WORDS.findall(t or "")) for t in TEXTS[2:7]]


def test_hashes_follow_words_not_places():
    def hashed(text, fold):
        data = np.frombuffer(text.encode(), np.uint8)
        s, e, _ = word_spans(data, np.array([0, len(data)]))
        return word_hashes(data, s, e, fold).tolist()

    a, b = hashed("foo Bar foo bar", False), hashed("bar foo", False)
    assert a[0] == a[2] == b[1] and a[3] == b[0] and a[1] != a[3]
    folded = hashed("foo Bar foo bar É é", True)
    assert folded[1] == folded[3] and folded[4] != folded[5]
    assert len(set(hashed(" ".join(map(str, range(20_000))), False))) == 20_000


def test_rolling_depends_on_order():
    w = np.arange(10, dtype=np.uint64)
    assert len(roll_hashes(w, 3)) == 8 and len(roll_hashes(w, 11)) == 0
    assert roll_hashes(w[:3], 3)[0] != roll_hashes(w[:3][::-1].copy(), 3)[0]


def test_tables_of_separators():
    assert [b for b in range(256) if SPACE[b]] == [9, 10, 11, 12, 13, 32]
    assert not NONLETTER[ord("q")] and NONLETTER[ord("1")] and not NONLETTER[200]


@pytest.mark.parametrize("n", [0, 1, 2, 7, 1000, 20_000])
def test_perfect_hash_is_minimal(n):
    keys = np.frombuffer(b"".join(hashlib.sha256(str(i).encode()).digest() for i in range(n)), "<u8").reshape(-1, 4)
    made = PerfectHash.build(keys)
    assert sorted(made.find(keys).tolist()) == list(range(n))
    other = np.frombuffer(b"".join(hashlib.sha256(f"x{i}".encode()).digest() for i in range(50)), "<u8").reshape(-1, 4)
    found = made.find(other)
    assert ((found >= -1) & (found < max(n, 1))).all()


def test_perfect_hash_refuses_equal_keys():
    keys = np.ones((2, 4), dtype=np.uint64)
    with pytest.raises(ValueError):
        PerfectHash.build(keys)


@pytest.mark.parametrize("pct", [80, 90])
def test_signature_tree_loses_no_link(pct):
    rng = random.Random(3)
    sets = []
    for _ in range(60):
        base = set(rng.sample(range(5000), rng.choice([1, 3, 12, 80, 300])))
        for _ in range(rng.choice([1, 1, 4])):
            sets.append({x for x in base if rng.random() > 0.03} | {rng.randrange(5000) for _ in range(rng.choice([0, 1, 3]))})
    bits = np.zeros((len(sets), 16), dtype=np.uint64)
    for k, s in enumerate(sets):
        for x in s:
            at = x * 2654435761 % 1024
            bits[k, at // 64] |= np.uint64(1 << (at % 64))
    size, group = np.array([len(s) for s in sets]), np.arange(len(sets))
    group[:9] = 0
    wanted = {
        (i, j) for i in range(len(sets)) for j in range(i)
        if group[i] != group[j] and 100 * len(sets[i] & sets[j]) >= pct * len(sets[i] | sets[j])
    }
    got = [(max(a, b), min(a, b)) for x, y in Forest(np.zeros(len(sets), np.int64), bits, size, group).pairs(np.array([0]), np.array([0]), pct) for a, b in zip(x.tolist(), y.tolist(), strict=True)]
    assert len(got) == len(set(got)) and wanted <= set(got)
    half = len(sets) // 2
    across = Forest((np.arange(len(sets)) >= half).astype(np.int64), bits, size, group).pairs(np.array([0]), np.array([1]), pct)
    met = {(int(b), int(a)) for x, y in across for a, b in zip(x, y, strict=True)}
    assert {(i, j) for i, j in wanted if i >= half > j} <= met
    for i, j in [(3, 7), (100, 95)]:
        least = int(least_overlap(np.int64(i), np.int64(j), pct))
        assert 100 * least >= pct * (i + j - least) and 100 * (least - 1) < pct * (i + j - least + 1)


def test_equal_hashes_of_different_windows_stay_apart(monkeypatch):
    import viewgap.llm.substring_dedup as module

    monkeypatch.setattr(module, "roll_hashes", lambda words, k: np.zeros(len(words) - k + 1, dtype=np.uint64))
    words = np.array([1, 2, 3, 1, 2, 4, 1, 2, 3], dtype=np.uint64)
    at, doc = np.array([0, 3, 6]), np.array([5, 1, 9])
    assert repeats(words, at, doc, 3).tolist() == [False, False, True]
