import hashlib
import random
import re
from collections import defaultdict

import numpy as np
import pytest

from viewgap.llm import exact_dedup, ngram_join, signature_tree, substring_dedup

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long, digest string, token long"


def frame(spark, texts):
    """Rows of (doc_id, text) with the other columns, two of them named like columns within."""
    return spark.createDataFrame([(i, t, "en", "s", 0, "x", 1) for i, t in texts], SCHEMA)


def normal(t):
    return re.sub(r"[\x20\x09-\x0D]", "", t or "")


EDGE = [(5, "a b"), (3, "ab"), (9, "a  b\n"), (1, None), (2, ""), (4, " \t"), (7, "é é"), (7, "é é"), (8, "éé"), (None, "ab"), (None, "solo"), (10, "x" * 200_000), (11, "x" * 200_000 + " ")]


def brute_exact(texts):
    groups = defaultdict(list)
    for i, t in texts:
        groups[normal(t)].append((-len(t or ""), i is None, i or 0, i))
    return {key: (min(rows)[3], len(rows)) for key, rows in groups.items()}


def test_exact_matches_brute_force(spark):
    got = exact_dedup.dedup(frame(spark, EDGE)).collect()
    wanted = brute_exact(EDGE)
    sha = {hashlib.sha256(k.encode()).hexdigest(): v for k, v in wanted.items()}
    assert len(got) == len(EDGE)
    for r in got:
        assert (r.keep_id, r.group_size) == sha[r.text_sha256]
        assert r.kept == (r.doc_id == r.keep_id)


def test_exact_empty_table(spark):
    assert exact_dedup.dedup(frame(spark, [])).count() == 0
    assert exact_dedup.keep_first(frame(spark, [])).count() == 0


def test_exact_against_earlier_history(spark):
    old = exact_dedup.history(exact_dedup.digests(frame(spark, [(1, "seen before"), (2, "other")])))
    got = {r.doc_id: (r.keep_id, r.kept) for r in exact_dedup.dedup(frame(spark, [(10, "seen  before"), (11, "new"), (12, "n e w"), (13, "alone")]), old).collect()}
    assert got == {10: (1, False), 11: (12, False), 12: (12, True), 13: (13, True)}


def test_exact_keeps_columns_and_one_row_each(spark):
    kept = exact_dedup.keep_first(frame(spark, EDGE))
    assert kept.columns == frame(spark, []).columns
    assert sorted(map(str, [r.doc_id for r in kept.collect()])) == sorted(map(str, [9, 4, 7, None, 11]))


def test_exact_hot_group_is_split(spark, monkeypatch):
    monkeypatch.setattr(exact_dedup, "ROWS_PER_COPY", 50)
    rows = [(i, "same" if i % 3 else f"t{i}") for i in range(600)]
    got = exact_dedup.dedup(frame(spark, rows)).collect()
    assert len(got) == 600 and {r.keep_id for r in got if r.group_size > 1} == {1} and sum(r.kept for r in got) == 201


def shingles(text, width):
    words = re.findall(r"[^\x20\x09-\x0D]+", re.sub("[A-Z]", lambda m: m[0].lower(), text or ""))
    if len(words) < width:
        return frozenset([tuple(words)] if words else [])
    return frozenset(tuple(words[k : k + width]) for k in range(len(words) - width + 1))


def brute_components(texts, width, pct):
    ids = sorted({i for i, _ in texts if i is not None})
    sets = [(i, shingles(t, width)) for i, t in texts if i is not None]
    root = {i: i for i in ids}

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    for k, (i, a) in enumerate(sets):
        for j, b in sets[:k]:
            if a and b and 100 * len(a & b) >= pct * len(a | b):
                x, y = find(i), find(j)
                root[max(x, y)] = min(x, y)
    return {i: find(i) for i in ids}


def corpus(seed, n=120):
    rng = random.Random(seed)
    words = [f"w{k}" for k in range(300)]
    passage = " ".join(rng.choices(words, k=40))
    out, made = [], []
    for i in range(n):
        pick = rng.random()
        if made and pick < 0.5:
            t = rng.choice(made).split(" ")
            for _ in range(rng.choice([0, 1, 1, 2, 6])):
                t[rng.randrange(len(t))] = rng.choice(words)
            t = " ".join(t)
        else:
            t = " ".join(rng.choices(words, k=rng.choice([1, 2, 3, 5, 30, 60, 200, 400])))
        if rng.random() < 0.3:
            t = passage + " " + t
        made.append(t)
        out.append((i * 3 + 1, t.upper() if rng.random() < 0.2 else t))
    rng.shuffle(out)
    return out


@pytest.mark.parametrize(("width", "pct", "seed"), [(3, 90, 1), (5, 80, 2), (2, 60, 3)])
def test_near_groups_match_brute_force(spark, width, pct, seed):
    texts = [*corpus(seed), (2000, None), (2001, ""), (2002, " \n"), (2003, "one"), (2004, "ONE"), (2005, "one two"), (None, "one")]
    got = {r.doc_id: r for r in ngram_join.group(frame(spark, texts), width, pct).collect()}
    wanted = brute_components(texts, width, pct)
    assert len(got) == len(texts)
    assert {i: r.component_id for i, r in got.items() if i is not None} == wanted
    assert got[None].component_id is None
    assert all(got[i].n_shingles == len(shingles(t, width)) for i, t in texts if i is not None)


def test_near_blocks_and_hubs_may_be_cut(spark, monkeypatch):
    monkeypatch.setattr(ngram_join, "BLOCK_LOAD", 5)
    monkeypatch.setattr(ngram_join, "HUB_LOAD", 300)
    monkeypatch.setattr(ngram_join, "ROWS_AT_ONCE", 7)
    monkeypatch.setattr(ngram_join, "BROADCAST_IDS", 0)
    monkeypatch.setattr(ngram_join, "FREQUENT_TOKENS", 3)
    texts = corpus(4)
    got = {r.doc_id: r.component_id for r in ngram_join.group(frame(spark, texts), 3, 80).collect()}
    assert got == brute_components(texts, 3, 80)


@pytest.mark.parametrize(("fan", "seed"), [(2, 1), (8, 2), (3, 3)])
def test_signature_trees_lose_no_linked_pair(monkeypatch, fan, seed):
    monkeypatch.setattr(signature_tree, "FAN", fan)
    monkeypatch.setattr(signature_tree, "PAIRS_AT_ONCE", 50)
    rng = np.random.default_rng(seed)
    pct, sets, block, side = 75, [], [], []
    for k in range(260):
        if k % 3 and sets:
            base = sets[int(rng.integers(len(sets)))]
            keep = base[rng.random(len(base)) > 0.08]
        else:
            keep = np.zeros(0, np.uint64)
        fresh = rng.integers(0, 2**63, int(rng.choice([1, 3, 20, 90, 700])) if not len(keep) else int(rng.integers(1 + len(keep) // 9)), dtype=np.int64).view(np.uint64)
        sets.append(np.unique(np.concatenate([keep, fresh])))
        block.append(int(rng.integers(4)))
        side.append(int(block[-1] == 3 and rng.random() < 0.5))
    block, side = np.unique(block, return_inverse=True)[1], np.array(side)
    group = rng.integers(0, 200, len(sets))
    size = np.array([len(x) for x in sets])
    bits = [signature_tree.signature(x) for x in sets]
    got = [tuple(sorted(p)) for i, j in signature_tree.open_pairs(block, side, bits, size, group, pct) for p in zip(i.tolist(), j.tolist())]
    assert len(got) == len(set(got))
    linked, apart = set(), 0
    for i in range(len(sets)):
        for j in range(i):
            if block[i] == block[j] and group[i] != group[j] and (block[i] != 3 or side[i] != side[j]):
                common = len(np.intersect1d(sets[i], sets[j]))
                linked |= {(j, i)} if 100 * common >= pct * (size[i] + size[j] - common) else set()
                apart += 100 * common < 50 * (size[i] + size[j] - common)
    assert linked and linked <= set(got) and len(got) < len(linked) + apart / 20


def test_near_repeated_ids_are_one_node(spark):
    texts = [(1, "a b c d e f g"), (2, "a b c d e f g"), (2, "q r s t u v w"), (3, "q r s t u v w"), (4, "q r s t u v w x")]
    got = {(r.doc_id, r.component_id) for r in ngram_join.group(frame(spark, texts), 3, 80).collect()}
    assert got == {(1, 1), (2, 1), (3, 1), (4, 1)}


def test_near_keep_one_and_empty(spark):
    texts = [(1, "a b c d e f g"), (2, "a b c d e f g"), (3, "other words here now and then"), (None, "a b c d e f g")]
    kept = ngram_join.keep_one(frame(spark, texts))
    assert kept.columns == frame(spark, []).columns and sorted(str(r.doc_id) for r in kept.collect()) == ["1", "3", "None"]
    assert ngram_join.group(frame(spark, [])).count() == 0


def brute_substrings(texts, k):
    words = [(i, re.findall(r"[^\x20\x09-\x0D]+", t or "")) for i, t in texts]
    first = {}
    for i, w in words:
        if i is not None:
            for a in range(len(w) - k + 1):
                key = tuple(w[a : a + k])
                first[key] = min(first.get(key, i), i)
    out = []
    for i, w in words:
        off = set()
        if i is not None:
            for a in range(len(w) - k + 1):
                if first[tuple(w[a : a + k])] < i:
                    off.update(range(a, a + k))
        kept = " ".join(x for n, x in enumerate(w) if n not in off)
        out.append((i, len(w), len(off), hashlib.sha256(kept.encode()).hexdigest()))
    return sorted(map(str, out))


@pytest.mark.parametrize(("seed", "k", "m"), [(1, 13, 3), (2, 5, 2), (3, 4, 4)])
def test_substrings_match_brute_force(spark, seed, k, m):
    texts = [*corpus(seed), (5000, None), (5001, ""), (None, "w1 w2 w3"), (5002, "p q " * 40), (5003, "p q " * 40), (5003, "p q " * 40), (5003, "zz " * 30), (4, "\t".join(["zz"] * 40))]
    got = substring_dedup.dedup_words(frame(spark, texts), k, m).collect()
    assert sorted(str((r.doc_id, r.n_words, r.n_removed, r.kept_sha256)) for r in got) == brute_substrings(texts, k)


def test_substrings_in_small_chunks(spark, monkeypatch):
    monkeypatch.setattr(substring_dedup, "CHUNK_BYTES", 500)
    monkeypatch.setattr(substring_dedup, "STEP_BYTES", 300)
    texts = corpus(6)
    got = substring_dedup.dedup_words(frame(spark, texts), 6, 2).collect()
    assert sorted(str((r.doc_id, r.n_words, r.n_removed, r.kept_sha256)) for r in got) == brute_substrings(texts, 6)


def test_substrings_empty_table(spark):
    assert substring_dedup.dedup_words(frame(spark, [])).count() == 0


def test_components_on_paths_and_stars(spark):
    from viewgap.llm.graph import components

    edges = [(i, i + 1) for i in range(40)] + [(100, i) for i in range(101, 130)] + [(7, 7)]
    got = {r.node: r.root for r in components(spark.createDataFrame(edges, "u long, v long")).collect()}
    assert got == {**{i: 0 for i in range(41)}, **{i: 100 for i in range(100, 130)}}
    assert components(spark.createDataFrame([], "u long, v long")).count() == 0
