"""N-gram Jaccard join: groups of documents whose shingle sets overlap enough.

1. Every document becomes a set of shingle hashes. Equal sets are one class,
   named by its smallest id.
2. Classes that share a minimum hash are compared with the smallest of them,
   exactly. This folds groups of copies into components by stars, so a group
   costs as many comparisons as it has members.
3. The rest is exact. Classes are listed under the tokens of their prefix,
   frequent tokens last, so any two linked classes share one of them. Only
   tokens whose classes lie in several components matter. Those of such a token
   whose sizes are near each other meet in the block of the smallest of them, so
   a class enters a block once, however many tokens it shares there. Blocks form signature trees, whose
   dual traversal leaves the pairs that may be linked. These are compared exactly.
4. Components of all links found.
"""

from __future__ import annotations

import hashlib
import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from viewgap.llm.common import arrow_map, columns_of, keep, settled, small, spare
from viewgap.llm.graph import components
from viewgap.llm.signature_tree import least_overlap, open_pairs, signature
from viewgap.llm.textbytes import U64, mix64, roll_hashes, text_chunks, word_hashes, word_spans

WIDTH = 5
PCT = 80
#: Minimum hashes of a set under as many permutations.
KEYS = 4
#: Sizes of sets (in shingles) that one copy of a hub is compared with, and those in a block.
HUB_LOAD = 60_000
BLOCK_LOAD = 8_000_000
#: Rows of blocks that are walked together.
ROWS_AT_ONCE = 20_000
#: Tokens whose frequency is known when prefixes are ordered; the order changes no result.
FREQUENT_TOKENS = 1 << 20
BROADCAST_IDS = 300_000

def shingle_sets(column: pa.Array, width: int) -> Iterator[tuple[int, np.ndarray]]:
    """(row, sorted distinct shingle hashes) of every text.

    Words are folded to lower case in A to Z. A text of fewer words than
    ``width`` is one shingle of all its words; without words the set is empty.
    """
    for row, end, data, offsets in text_chunks(column, 1 << 20):
        starts, ends, first = word_spans(data, offsets)
        words = word_hashes(data, starts, ends, fold_case=True, seed=1)
        rolled = roll_hashes(words, width)
        for k in range(end - row):
            n = int(first[k + 1] - first[k])
            if n >= width:
                yield row + k, np.unique(rolled[first[k] : first[k + 1] - width + 1])
            elif n:
                yield row + k, roll_hashes(words[first[k] : first[k + 1]], n)
            else:
                yield row + k, np.zeros(0, dtype=U64)


def _prefix_length(n: int, pct: int) -> int:
    return n - (pct * n + 99) // 100 + 1 if n else 0


def _salts() -> np.ndarray:
    return mix64(np.arange(KEYS, dtype=U64) + U64(101))


def _digest(tokens: np.ndarray) -> bytes:
    return hashlib.blake2b(tokens.astype("<u8").tobytes(), digest_size=16).digest()


def _rows(width: int):
    salts = _salts()

    def work(batch: pa.RecordBatch):
        n, digest, keys, heavy = [], [], [], []
        seen: list[np.ndarray] = []
        for _, tokens in shingle_sets(batch.column(1), width):
            n.append(len(tokens))
            digest.append(_digest(tokens))
            keys.append([int(mix64(tokens ^ s).min().view(np.int64)) for s in salts] if len(tokens) else [])
            heavy.append(None)
            seen.append(tokens)
        # tokens that several texts of this batch hold, once for the batch; a part of the tokens at a time
        if seen:
            heavy[0] = []
            edges = np.linspace(0, 2**64 - 1, 9)[1:-1].astype(U64)
            cuts = [np.concatenate([[0], np.searchsorted(tokens, edges), [len(tokens)]]) for tokens in seen]
            for part in range(8):
                token, count = np.unique(np.concatenate([x[c[part] : c[part + 1]] for x, c in zip(seen, cuts, strict=True)]), return_counts=True)
                often = count >= 3
                heavy[0] += zip(token[often].view(np.int64).tolist(), count[often].tolist(), strict=True)
        kind = pa.list_(pa.struct([("token", pa.int64()), ("count", pa.int64())]))
        heavy = [None if x is None else [{"token": t, "count": c} for t, c in x] for x in heavy]
        yield pa.RecordBatch.from_arrays(
            [batch.column(0), pa.array(n, pa.int64()), pa.array(digest, pa.binary()), pa.array(keys, pa.list_(pa.int64())), pa.array(heavy, kind)],
            ["doc_id", "n", "digest", "keys", "heavy"],
        )

    return work


ROWS = "doc_id long, n long, digest binary, keys array<long>, heavy array<struct<token: long, count: long>>"


def _prefixes(width: int, pct: int, frequent: np.ndarray, grade: np.ndarray):
    """Each text's prefix tokens and bitmap; ``frequent`` tokens come last, by their grade."""
    order = np.argsort(frequent)
    sorted_tokens, grades = frequent[order], grade[order]

    def work(batch: pa.RecordBatch):
        tokens_out, bits_out, digests = [], [], []
        for _, tokens in shingle_sets(batch.column(1), width):
            length = _prefix_length(len(tokens), pct)
            if len(sorted_tokens) and len(tokens):
                at = np.searchsorted(sorted_tokens, tokens)
                known = at < len(sorted_tokens)
                known[known] = sorted_tokens[at[known]] == tokens[known]
                late = np.where(known, grades[np.minimum(at, len(grades) - 1)], 0)
                prefix = tokens[np.lexsort((tokens, late))[:length]]
            else:
                prefix = tokens[:length]
            tokens_out.append(prefix.view(np.int64))
            bits_out.append(signature(tokens))
            digests.append(_digest(tokens))
        flat = np.concatenate(tokens_out) if tokens_out else np.zeros(0, np.int64)
        ends = np.concatenate([[0], np.cumsum([len(x) for x in tokens_out])]).astype(np.int32)
        lists = pa.ListArray.from_arrays(pa.array(ends), pa.array(flat))
        yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(digests, pa.binary()), lists, pa.array(bits_out, pa.binary())], ["doc_id", "digest", "tokens", "bits"])

    return work


def _compare(width: int, pct: int):
    """Links of each hub's group; rows come sorted by group, the hub's own first.

    A text that is not the one its class is named for, as under a repeated id,
    is passed over.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        group, hub = None, np.zeros(0, dtype=U64)
        for batch in batches:
            keys = list(zip(*(batch.column(k).to_pylist() for k in range(3)), strict=True))
            own, ids, known = (batch.column(k).to_pylist() for k in range(3, 6))
            u, v = [], []
            for row, tokens in shingle_sets(batch.column(6), width):
                if _digest(tokens) != known[row]:
                    continue
                if own[row] == 0:
                    group, hub = keys[row], tokens
                    continue
                if group != keys[row]:
                    raise RuntimeError("a group came without its hub")
                if 100 * min(len(tokens), len(hub)) < pct * max(len(tokens), len(hub)):
                    continue
                at = np.searchsorted(hub, tokens)
                at[at == len(hub)] = 0
                if int((hub[at] == tokens).sum()) >= int(least_overlap(np.int64(len(tokens)), np.int64(len(hub)), pct)):
                    u.append(ids[row])
                    v.append(keys[row][0])
            yield pa.RecordBatch.from_arrays([pa.array(u, pa.int64()), pa.array(v, pa.int64())], ["u", "v"])

    return run


def _verified(docs: DataFrame, classes: DataFrame, pairs: DataFrame, width: int, pct: int) -> DataFrame:
    """Of ``pairs`` (a, b, n of a), those that are linked, as edges (u, v).

    The texts of one ``b`` meet in tasks, salted by the sizes that they hold;
    ``b`` is copied to each of its salts.
    """
    pairs = keep(pairs)
    named = classes.select("rep", "digest")
    load = pairs.groupBy("b").agg(F.ceil(F.sum("n") / F.lit(HUB_LOAD)).alias("copies"))
    hubs = load.join(named, F.col("b") == F.col("rep")).select("b", F.col("digest").alias("hub"), "copies")
    few = pairs.count() <= BROADCAST_IDS
    salted = pairs.join(F.broadcast(hubs) if few else hubs, "b").select(
        F.col("a").alias("id"), "b", "hub", F.pmod(F.xxhash64("a"), F.col("copies")).alias("salt"), F.lit(1).alias("own")
    )
    salted = salted.join(named, F.col("id") == F.col("rep")).select("id", "digest", "b", "hub", "salt", "own")
    copied = hubs.withColumn("salt", F.explode(F.sequence(F.lit(0).cast("long"), F.col("copies").cast("long") - 1))).select(
        F.col("b").alias("id"), F.col("hub").alias("digest"), "b", "hub", "salt", F.lit(0).alias("own")
    )
    asked = salted.unionByName(copied)
    texts = docs.join(F.broadcast(asked) if few else asked, F.col("doc_id") == F.col("id"))
    n = int(docs.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    dealt = texts.select("b", "hub", "salt", "own", "id", "digest", "text").repartition(n, "b", "hub", "salt")
    return dealt.sortWithinPartitions("b", "hub", "salt", "own", "id").mapInArrow(settled(_compare(width, pct)), "u long, v long")


def _blocks(pct: int):
    """Open pairs (a, b, n of a) of classes that meet in a block; rows come sorted by head, band and part pair."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        seen: list[np.ndarray] = []
        waiting, held = 0, []

        def work(table: pa.Table) -> None:
            nonlocal waiting
            ids, head, at, pair, side, group, size = (table[name].to_numpy() for name in ("rep", "head", "at", "pair", "side", "comp", "n"))
            new = np.concatenate([[True], (head[1:] != head[:-1]) | (at[1:] != at[:-1]) | (pair[1:] != pair[:-1])])
            for i, j in open_pairs(np.cumsum(new) - 1, side, table["bits"].to_pylist(), size, group, pct):
                x, y = np.where(ids[i] > ids[j], i, j), np.where(ids[i] > ids[j], j, i)
                seen.append(np.stack([ids[x], ids[y], size[x]]))
                waiting += len(x)

        def pairs() -> pa.RecordBatch:
            a, b, n = np.unique(np.concatenate(seen, axis=1), axis=1)
            return pa.RecordBatch.from_arrays([pa.array(v) for v in (a, b, n)], ["a", "b", "n"])

        for batch in batches:
            held.append(batch)
            if sum(len(x) for x in held) < ROWS_AT_ONCE:
                continue
            table = pa.Table.from_batches(held).combine_chunks()
            head, at, pair = (table[name].to_numpy() for name in ("head", "at", "pair"))
            # the last block may go on in the next batch
            cut = int(np.argmax((head == head[-1]) & (at == at[-1]) & (pair == pair[-1])))
            held = table.slice(cut).to_batches()
            if cut:
                work(table.slice(0, cut))
            if waiting > 1 << 20:
                yield pairs()
                seen, waiting = [], 0
        if held and sum(len(x) for x in held):
            work(pa.Table.from_batches(held).combine_chunks())
        if waiting:
            yield pairs()

    return run


def _frequent(rows: DataFrame) -> tuple[np.ndarray, np.ndarray]:
    """Tokens that many texts hold and the powers of two of their counts.

    Of the grades, a few dozen counts come to the driver; as many of the upper
    ones are taken as stay within ``FREQUENT_TOKENS``.
    """
    counts = rows.select(F.explode("heavy").alias("h")).groupBy("h.token").agg(F.sum("h.count").alias("count"))
    graded = keep(counts.select("token", F.floor(F.log2("count")).cast("int").alias("grade")))
    total, least = 0, 64
    for r in graded.groupBy("grade").count().orderBy(F.desc("grade")).collect():
        total += r["count"]
        if total > FREQUENT_TOKENS:
            break
        least = r["grade"]
    top = graded.where(F.col("grade") >= least).toArrow()
    return top["token"].to_numpy().astype(np.int64).view(U64), top["grade"].to_numpy().astype(np.int64)


def _band(n: Column, pct: int) -> Column:
    """Sizes of linked sets are in the same band or in neighbouring ones."""
    unit = 1.0001 * max(-math.log(pct / 100), 1e-9)
    return F.floor(F.log(n) / F.lit(unit)).cast("long")


def _candidates(docs: DataFrame, rows: DataFrame, classes: DataFrame, comps: DataFrame, width: int, pct: int) -> DataFrame:
    """Pairs of classes of different components that the signature trees leave."""
    frequent, grade = _frequent(rows)
    listed = arrow_map(docs, _prefixes(width, pct, frequent, grade), "doc_id long, digest binary, tokens array<long>, bits binary")
    held = classes.join(comps, F.col("rep") == F.col("node"), "left").select(
        "rep", F.col("digest").alias("_digest"), "n", F.coalesce("root", "rep").alias("comp")
    )
    listed = listed.join(small(keep(held), BROADCAST_IDS), (F.col("doc_id") == F.col("rep")) & (F.col("digest") == F.col("_digest")))
    if not rows.where("n > 0 and doc_id is not null").groupBy("doc_id", "digest").count().where("count > 1").isEmpty():
        listed = listed.dropDuplicates(["rep", "digest"])
    listed = keep(listed.select("rep", "comp", "n", "bits", "tokens"))
    entries = listed.select("rep", "comp", "n", F.explode("tokens").alias("token"))
    # one exchange by token: whose classes lie in several components, and are of like sizes if they are but two
    own = Window.partitionBy("token")
    shared = entries.select(
        "token", "rep", "comp", "n", _band(F.col("n"), pct).alias("band"),
        F.min("comp").over(own).alias("low"), F.max("comp").over(own).alias("high"), F.count(F.lit(1)).over(own).alias("members"),
        _band(F.min("n").over(own), pct).alias("small"), _band(F.max("n").over(own), pct).alias("large"),
    ).where("low < high and (members > 2 or large - small < 2)")
    # linked sets are in one band of sizes or in neighbouring ones: each class is listed in its own and in the next
    shared = shared.select("token", "rep", "comp", "n", "band", F.explode(F.array("band", F.col("band") + 1)).alias("at"))
    # the classes of a token and band meet in the block of the smallest of them, whatever tokens they share with it
    cell = Window.partitionBy("token", "at")
    block = shared.select(
        "rep", "n", "at", F.min("rep").over(cell).alias("head"),
        F.min("comp").over(cell).alias("low"), F.max("comp").over(cell).alias("high"), F.max("band").over(cell).alias("large"),
    ).where("low < high and large = at")
    block = keep(block.groupBy("head", "at", "rep").agg(F.max("n").alias("n")))
    loads = block.groupBy("head", "at").agg(F.ceil(F.sum("n") / F.lit(BLOCK_LOAD)).cast("long").alias("parts")).where("parts > 1")
    loads = keep(loads.select(F.col("head").alias("_head"), F.col("at").alias("_at"), "parts"))
    block = block.join(small(loads, BROADCAST_IDS), (F.col("head") == F.col("_head")) & (F.col("at") == F.col("_at")), "left")
    parts = F.coalesce("parts", F.lit(1).cast("long"))
    # a large block is cut into parts; each pair of parts is a block of its own
    spread = block.withColumn("part", F.pmod(F.xxhash64("rep"), parts)).withColumn("other", F.explode(F.sequence(F.lit(0).cast("long"), parts - 1)))
    spread = spread.select(
        "head", "at",
        (F.least("part", "other") * parts + F.greatest("part", "other")).alias("pair"),
        F.when(F.col("part") <= F.col("other"), 0).otherwise(1).cast("long").alias("side"),
        "rep",
    )
    signs = listed.select(F.col("rep").alias("_rep"), "comp", "n", "bits")
    signed = spread.join(signs, F.col("rep") == F.col("_rep")).select("head", "at", "pair", "side", "rep", "comp", "n", "bits")
    n = int(docs.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    dealt = signed.repartition(n, "head", "at", "pair").sortWithinPartitions("head", "at", "pair")
    return dealt.mapInArrow(settled(_blocks(pct)), "a long, b long, n long").distinct()


def _size_fits(a: Column, b: Column, pct: int) -> Column:
    return 100 * F.least(a, b) >= pct * F.greatest(a, b)


def group(docs: DataFrame, width: int = WIDTH, pct: int = PCT) -> DataFrame:
    """doc_id, n_shingles and component_id for every row of ``docs`` (doc_id, text).

    Documents are linked when 100 * intersection >= ``pct`` * union of their
    shingle sets. component_id is the smallest id that links reach, the row's
    own included. Null, empty and wordless texts have no shingles and no
    links. Rows that share an id are one node of the graph. A row without id
    has no links and a null component. No rows give no rows.
    """
    docs = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    rows = keep(arrow_map(docs, _rows(width), ROWS))
    full = rows.where("n > 0 and doc_id is not null")
    classes = keep(
        full.groupBy("digest").agg(F.min("doc_id").alias("rep"), F.min("n").alias("n"), F.min("keys").alias("keys"))
    )
    # an id in several classes ties them together; few ids are, so only theirs are joined
    several = full.groupBy("doc_id").agg(F.min("digest").alias("one"), F.max("digest").alias("two")).where("one != two")
    named = classes.select(F.col("digest").alias("_d"), "rep")
    tied = full.select("doc_id", "digest").join(several.select(F.col("doc_id").alias("_i")), F.col("doc_id") == F.col("_i"))
    tied = tied.join(named, F.col("digest") == F.col("_d")).groupBy("doc_id").agg(F.min("rep").alias("low"), F.collect_set("rep").alias("reps"))
    ties = tied.select(F.explode("reps").alias("u"), F.col("low").alias("v")).where("u != v")

    keyed = classes.select("rep", "n", F.posexplode("keys").alias("place", "key"))
    hubs = keyed.groupBy("place", "key").agg(F.min(F.struct("rep", "n")).alias("hub"), F.count(F.lit(1)).alias("members")).where("members > 1")
    near = keyed.join(hubs.select(F.col("place").alias("_p"), F.col("key").alias("_k"), "hub"), (F.col("place") == F.col("_p")) & (F.col("key") == F.col("_k")))
    near = near.where((F.col("rep") != F.col("hub.rep")) & _size_fits(F.col("n"), F.col("hub.n"), pct)).select(
        F.col("rep").alias("a"), F.col("hub.rep").alias("b"), "n"
    ).distinct()
    small = docs.where(F.col("doc_id").isNotNull())
    stars = keep(_verified(small, classes, near, width, pct).unionByName(ties.select("u", "v")))
    comps = keep(components(stars))

    left = _candidates(small, rows, classes, comps, width, pct)
    links = keep(_verified(small, classes, left, width, pct))
    if not links.isEmpty():
        comps = keep(components(stars.unionByName(links)))
    roots = comps.select("node", "root")
    counted = rows.select("doc_id", "n", F.when(F.col("n") > 0, F.col("digest")).alias("digest"))
    return (
        counted.join(named, (F.col("digest") == F.col("_d")) & F.col("doc_id").isNotNull(), "left")
        .join(roots, F.col("rep") == F.col("node"), "left")
        .select("doc_id", F.col("n").alias("n_shingles"), F.coalesce("root", "rep", "doc_id").alias("component_id"))
    )


def keep_one(docs: DataFrame, width: int = WIDTH, pct: int = PCT) -> DataFrame:
    """One row of each group, that of its smallest id, with all its columns.

    Rows without id stay, as do rows without words. Of rows that repeat the
    kept id all stay. No rows give no rows.
    """
    (name,) = spare(docs, "g_id")
    found = keep(group(docs, width, pct).where("doc_id is not null and component_id < doc_id").select(F.col("doc_id").alias(name)).distinct())
    # few ids go to all tasks; more of them meet the texts by a shuffle
    return docs.join(small(found, BROADCAST_IDS), F.col("doc_id").cast("long") == F.col(name), "left_anti").select(columns_of(docs))
