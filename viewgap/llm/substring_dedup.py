"""Substring dedup by super-k-mers.

A window is ``k`` consecutive words. Its minimiser is the smallest hash among
its runs of ``m`` words; runs that are common in the corpus come last in that
order, so that a common phrase names a bucket only where a window has nothing
rarer. Consecutive windows that share a minimiser travel to
its bucket as one packed string, the original bytes from the first window's
first word to the last one's last; strings for one bucket are compressed
together. In a bucket all windows are sorted, equal ones meet, and those that
do not start in the document with the smallest id are marked.

Skew: before anything travels, windows are compared within the map task's
chunk of texts, and those that repeat a smaller document there are marked at
once. So a passage or a group of copies that a third of the rows hold sends
one string a chunk, not one a row.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import zstandard
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from viewgap.llm.common import arrow_map, byte_total, keep, settle, small
from viewgap.llm.textbytes import U64, roll_hashes, text_chunks, word_hashes, word_spans

K = 13
M = 3
#: Bytes of text in a map task's chunk, and those of the input for each bucket.
CHUNK_BYTES = 12 << 20
BUCKET_BYTES = 6 << 20
STEP_BYTES = 1 << 20
#: Buckets that one task takes, and the compression level of packed strings.
BUCKETS_A_TASK = 4
LEVEL = 5
#: Common runs of words that come last as minimisers: at most so many, found in one of so
#: many documents, each with at least this share of a chunk's strings. They only balance the
#: buckets, as the order of minimisers changes no result.
COMMON = 4096
ONE_IN = 16
COMMON_SHARE = 1 / 8192
SHIPPED = "bucket long, payload binary"
RUNS = "doc_id long, text_key long, first long, last long"


def _hash_words(data: np.ndarray, offsets: np.ndarray):
    """Word starts and ends in ``data``, first word of each row, and word hashes, a few MB at a time."""
    starts, ends, firsts, hashes, row, base = [], [], [np.zeros(1, np.int64)], [], 0, 0
    n = len(offsets) - 1
    while row < n:
        end = min(max(int(np.searchsorted(offsets, offsets[row] + STEP_BYTES, "right")) - 1, row + 1), n)
        part, at = data[offsets[row] : offsets[end]], offsets[row]
        s, e, first = word_spans(part, offsets[row : end + 1] - at)
        hashes.append(word_hashes(part, s, e))
        starts.append(s + at)
        ends.append(e + at)
        firsts.append(first[1:] + base)
        base += len(s)
        row = end
    none = [np.zeros(0, np.int64)]
    return (np.concatenate(starts or none), np.concatenate(ends or none), np.concatenate(firsts), np.concatenate(hashes or [np.zeros(0, U64)]))


def _window_starts(first: np.ndarray, k: int) -> tuple[np.ndarray, np.ndarray]:
    """Indices of words that start a window, and the row of each."""
    count = np.maximum(np.diff(first) - k + 1, 0)
    row = np.repeat(np.arange(len(count)), count)
    before = np.cumsum(count) - count
    return first[:-1][row] + np.arange(len(row)) - before[row], row


def repeats(words: np.ndarray, at: np.ndarray, doc: np.ndarray, k: int) -> np.ndarray:
    """Which windows (by their first word) also start in a document with a smaller id.

    Windows are sorted by hash; windows of equal hash count as equal only if
    the hashes of all their words are.
    """
    if not len(at):
        return np.zeros(0, dtype=bool)
    h = roll_hashes(words, k)[at]
    order = np.argsort(h, kind="stable")
    new = np.empty(len(at), dtype=bool)
    new[0] = True
    new[1:] = h[order[1:]] != h[order[:-1]]
    near = np.flatnonzero(~new)
    a, b = at[order[near]], at[order[near - 1]]
    differ = np.zeros(len(near), dtype=bool)
    for j in range(k):
        differ |= words[a + j] != words[b + j]
    if differ.any():
        columns = [words[at + j] for j in range(k)]
        order = np.lexsort((*columns, h))
        new[1:] = False
        for c in (*columns, h):
            new[1:] |= c[order[1:]] != c[order[:-1]]
    heads = np.flatnonzero(new)
    least = np.minimum.reduceat(doc[order], heads)
    out = np.empty(len(at), dtype=bool)
    out[order] = doc[order] > np.repeat(least, np.diff(np.append(heads, len(at))))
    return out


def _runs(on: np.ndarray, *keys: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """First index and length of runs of true entries whose neighbours agree: each key is
    constant in a run, but for the first, which grows by one."""
    index = np.flatnonzero(on)
    if not len(index):
        return index, index
    cut = index[1:] != index[:-1] + 1
    cut |= keys[0][index[1:]] != keys[0][index[:-1]] + 1
    for key in keys[1:]:
        cut |= key[index[1:]] != key[index[:-1]]
    heads = np.concatenate([[0], np.flatnonzero(cut) + 1])
    return index[heads], np.diff(np.append(heads, len(index)))


#: Kinds of the packed columns: id, key of the text, first word, length.
PACKED = ("<i8", "<i8", "<i4", "<i4")


def _pack(kind: int, arrays: list[np.ndarray], text: bytes) -> bytes:
    head = np.array([kind, len(arrays[0])], dtype="<i8").tobytes()
    raw = head + b"".join(x.astype(t).tobytes() for x, t in zip(arrays, PACKED, strict=True)) + text
    return zstandard.ZstdCompressor(level=LEVEL).compress(raw)


def _unpack(payload: bytes) -> tuple[int, list[np.ndarray], bytes]:
    raw = zstandard.ZstdDecompressor().decompress(payload)
    kind, n = np.frombuffer(raw, dtype="<i8", count=2).tolist()
    at, arrays = 16, []
    for t in PACKED:
        arrays.append(np.frombuffer(raw, dtype=t, count=n, offset=at).astype(np.int64))
        at += n * np.dtype(t).itemsize
    return kind, arrays, raw[at:]


def _minimisers(words: np.ndarray, at: np.ndarray, k: int, m: int, common: np.ndarray) -> np.ndarray:
    """The minimiser of each window; those of ``common`` (sorted) have the highest bit set."""
    grams = roll_hashes(words, m) >> U64(1)
    if len(common):
        place = np.searchsorted(common, grams)
        place[place == len(common)] = 0
        grams |= (common[place] == grams).astype(U64) << U64(63)
    least = grams[at].copy()
    for j in range(1, k - m + 1):
        np.minimum(least, grams[at + j], out=least)
    return least


def _strings(ids: np.ndarray, data: np.ndarray, offsets: np.ndarray, k: int, m: int, common: np.ndarray):
    """Windows of a chunk: (starts, ends, first, words, at, row, which are marked, minimisers)."""
    starts, ends, first, words = _hash_words(data, offsets)
    at, row = _window_starts(first, k)
    marked = repeats(words, at, ids[row], k)
    least = _minimisers(words, at, k, m, common) if len(at) else np.zeros(0, U64)
    return starts, ends, first, words, at, row, marked, least


def _ship(
    ids: np.ndarray, keys: np.ndarray, data: np.ndarray, offsets: np.ndarray, buckets: int, k: int, m: int, common: np.ndarray
) -> Iterator[tuple[int, bytes]]:
    """Packed strings of one chunk of texts by bucket, and the windows marked within it."""
    starts, ends, first, words, at, row, marked, least = _strings(ids, data, offsets, k, m, common)
    if not len(at):
        return
    head, n = _runs(marked, at, row)
    if len(head):
        pos = at[head] - first[:-1][row[head]]
        own = row[head]
        yield int(words[at[head[0]]] % U64(buckets)), _pack(1, [ids[own], keys[own], pos, pos + n - 1 + k], b"")
    head, n = _runs(~marked, at, row, least)
    if not len(head):
        return
    bucket = (least[head] % U64(buckets)).astype(np.int64)
    order = np.argsort(bucket, kind="stable")
    head, n, bucket = head[order], n[order], bucket[order]
    own, lo = row[head], starts[at[head]]
    hi = ends[at[head] + n - 1 + k - 1]
    pos, raw = at[head] - first[:-1][own], data.tobytes()
    cuts = np.append(np.flatnonzero(np.concatenate([[True], bucket[1:] != bucket[:-1]])), len(bucket))
    for a, b in zip(cuts[:-1].tolist(), cuts[1:].tolist(), strict=True):
        text = b"".join([raw[x:y] for x, y in zip(lo[a:b].tolist(), hi[a:b].tolist(), strict=True)])
        yield int(bucket[a]), _pack(0, [ids[own[a:b]], keys[own[a:b]], pos[a:b], hi[a:b] - lo[a:b]], text)


def _bucket_runs(k: int):
    def run(rows: pa.Table) -> pa.Table:
        done, strings, texts = [], [], []
        for payload in rows["payload"].to_pylist():
            kind, arrays, text = _unpack(payload)
            (done if kind else strings).append(arrays)
            texts.append(text)
        columns = [np.concatenate([x[j] for x in done]) if done else np.zeros(0, np.int64) for j in range(4)]
        if strings:
            ids, keys, pos, size = (np.concatenate([x[j] for x in strings]) for j in range(4))
            offsets = np.concatenate([[0], np.cumsum(size)])
            _, _, first, words = _hash_words(np.frombuffer(b"".join(texts), dtype=np.uint8), offsets)
            at, own = _window_starts(first, k)
            head, n = _runs(repeats(words, at, ids[own], k), at, own)
            begin = pos[own[head]] + at[head] - first[:-1][own[head]]
            found = [ids[own[head]], keys[own[head]], begin, begin + n - 1 + k]
            columns = [np.concatenate(x) for x in zip(columns, found, strict=True)]
        settle()
        return pa.table({name: pa.array(x, pa.int64()) for name, x in zip(("doc_id", "text_key", "first", "last"), columns, strict=True)})

    return run


def common_runs(docs: DataFrame, k: int = K, m: int = M) -> np.ndarray:
    """Hashes of the runs of ``m`` words that name the most string bytes, from one in ``ONE_IN`` documents."""

    def count(batch: pa.RecordBatch):
        ids = batch.column(0).to_numpy()
        for row, end, data, offsets in text_chunks(batch.column(1), CHUNK_BYTES):
            starts, ends, _, _, at, own, marked, least = _strings(ids[row:end], data, offsets, k, m, np.zeros(0, U64))
            head, n = _runs(~marked, at, own, least)
            if not len(head):
                continue
            gram, place = np.unique(least[head], return_inverse=True)
            load = np.bincount(place, ends[at[head] + n - 1 + k - 1] - starts[at[head]]).astype(np.int64)
            most = load >= max(load.sum() * COMMON_SHARE, 1)
            yield pa.RecordBatch.from_arrays([pa.array(gram[most].view(np.int64)), pa.array(load[most])], ["gram", "load"])

    some = docs.where(F.col("doc_id").isNotNull() & F.col("text").isNotNull() & (F.pmod(F.xxhash64("doc_id"), F.lit(ONE_IN)) == 0))
    loads = arrow_map(some.select("doc_id", "text"), count, "gram long, load long").groupBy("gram").agg(F.sum("load").alias("load"))
    top = loads.orderBy(F.desc("load"), "gram").limit(COMMON).toArrow()
    return np.sort(top["gram"].to_numpy().astype(np.int64).view(U64))


def repeated_runs(docs: DataFrame, k: int = K, m: int = M) -> DataFrame:
    """Runs of words [first, last) of windows that also start in a smaller document.

    ``docs`` has doc_id, text and text_key. Rows without id or text have none.
    Runs of one text may overlap.
    """
    buckets = max(16, -(-byte_total(docs) // BUCKET_BYTES))
    common = common_runs(docs, k, m)

    def ship(batch: pa.RecordBatch):
        ids, keys = batch.column(0).to_numpy(), batch.column(2).to_numpy()
        for row, end, data, offsets in text_chunks(batch.column(1), CHUNK_BYTES):
            got = list(_ship(ids[row:end], keys[row:end], data, offsets, buckets, k, m, common))
            if got:
                yield pa.RecordBatch.from_arrays([pa.array([x[0] for x in got], pa.int64()), pa.array([x[1] for x in got], pa.binary())], ["bucket", "payload"])

    held = docs.where(F.col("doc_id").isNotNull() & F.col("text").isNotNull()).select("doc_id", "text", "text_key")
    # as many tasks as the buckets need, however few partitions the session asks for, and as many buckets for each
    tasks = -(-buckets // BUCKETS_A_TASK)
    dealt = arrow_map(held, ship, SHIPPED).withColumn("task", F.pmod("bucket", F.lit(tasks)).cast("int")).repartitionById(tasks, "task")
    return dealt.groupBy("task", "bucket").applyInArrow(_bucket_runs(k), RUNS)


def _keyed(docs: DataFrame) -> DataFrame:
    """doc_id, text and text_key, which tells the texts of a repeated id apart and is 0 for all others."""
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    again = keep(rows.where("doc_id is not null").groupBy("doc_id").count().where("count > 1").select(F.col("doc_id").alias("_again")))
    key = F.when(F.col("_again").isNotNull(), F.xxhash64("text")).otherwise(F.lit(0).cast("long"))
    return rows.join(small(again), F.col("doc_id") == F.col("_again"), "left").select("doc_id", "text", key.alias("text_key"))


def covered(n_words: int, runs: list | None) -> np.ndarray:
    """Which of ``n_words`` words the runs cover."""
    out = np.zeros(n_words + 1, dtype=np.int64)
    if runs:
        pairs = np.array([(r["first"], r["last"]) for r in runs], dtype=np.int64)
        np.add.at(out, pairs[:, 0], 1)
        np.add.at(out, pairs[:, 1], -1)
    return np.cumsum(out)[:-1] > 0


def dedup_words(docs: DataFrame, k: int = K, m: int = M) -> DataFrame:
    """Every row of ``docs`` (doc_id, text) with its kept text: doc_id, n_words, n_removed, kept, kept_sha256.

    A word goes when a window of ``k`` words covers it whose words also start
    in a document with a smaller doc_id, judged on the input. Kept words are
    joined by one space. Null and empty texts have no words. A row without id
    neither loses words nor takes any. Rows that repeat an id lose words only
    to smaller ids, not to each other. Other columns are not read, whatever
    their names. No rows give no rows.
    """
    rows = _keyed(docs)
    runs = repeated_runs(rows, k, m).groupBy("doc_id", "text_key").agg(F.collect_list(F.struct("first", "last")).alias("runs"))
    runs = runs.select(F.col("doc_id").alias("_id"), F.col("text_key").alias("_key"), "runs")
    joined = rows.join(runs, (F.col("doc_id") == F.col("_id")) & (F.col("text_key") == F.col("_key")), "left").select("doc_id", "text", "runs")

    def work(batch: pa.RecordBatch):
        total, gone, kept, shas = [], [], [], []
        for text, runs in zip(batch.column(1), batch.column(2), strict=True):
            words = (text.as_py() or "").encode().split()
            total.append(len(words))
            found = runs.as_py()
            if found:
                off = covered(len(words), found)
                gone.append(int(off.sum()))
                words = [w for w, x in zip(words, off.tolist(), strict=True) if not x]
            else:
                gone.append(0)
            raw = b" ".join(words)
            kept.append(raw.decode())
            shas.append(hashlib.sha256(raw).hexdigest())
        arrays = [batch.column(0), pa.array(total, pa.int64()), pa.array(gone, pa.int64()), pa.array(kept, pa.string()), pa.array(shas, pa.string())]
        yield pa.RecordBatch.from_arrays(arrays, ["doc_id", "n_words", "n_removed", "kept", "kept_sha256"])

    return arrow_map(joined, work, "doc_id long, n_words long, n_removed long, kept string, kept_sha256 string")
