"""Local image descriptors for media columns: cropped and edited copies by geometry.

1. An image is decoded to grey values and gets corners on several scales.
   Each corner is turned to its patch's main direction and described by 256
   brightness comparisons.
2. Images with equal pixels are one class. Descriptors of different classes
   meet in Hamming tables: two descriptors that agree in one of the tables'
   bit ranges share an entry there, and match if they differ in few bits.
3. Two classes are compared by their mutual nearest descriptors and one
   similarity transform (shift, turn, scale) that most matches must obey.
   Those that pass are linked. First each class is compared with one class of
   its entries, in large entries a few times with another one, which folds
   groups of copies into components at a cost in proportion to their members.
   Every pair that matches in an entry and is not connected yet is compared.
4. Groups are the components of all links.
"""

from __future__ import annotations

import hashlib
import struct
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from viewgap.llm.common import arrow_map, keep, shuffles_dropped, small
from viewgap.llm.graph import components
from viewgap.llm.textbytes import U64, mix64

#: Each scale is smaller than the one before by this factor; an image has as many as its sides allow.
SHRINK = 1.25
LEAST_SIDE = 24
#: Corners are taken per area: the strongest of every square of pixels of a scale.
AREA = 24
CORNERS_PER_AREA = 2
RADIUS = 9
BITS = 256
#: Hamming tables: each takes an equal share of the descriptor's bits.
TABLES = 4
#: Rounds in which each class is compared with one other; they change no group.
TURNS = 3
#: Entries with more members take part in all rounds; those with fewer are settled by all pairs after the first.
FEW = 16
#: Entries of more classes are compared by chunks of this size, a pair of chunks a task.
CELL = 512
#: Pairs of descriptors in large entries that are sought at once, without further rounds.
EASY = 1 << 20
#: Pairs of two components of a cell that are compared before all others are.
TRIED = 2
#: Pairs travel with a picture each; so many for each class, or ``AT_LEAST``, are compared at once, the rest after them.
PER_CLASS = 1
AT_LEAST = 1 << 15
#: Bits that matched descriptors may differ in; matches that must obey one transform.
FAR_BITS = 56
LEAST_INLIERS = 7
#: Transforms that are tried for two images; where matches give more pairs, an even choice of them is.
TRIALS = 4096
#: Pairs of descriptors that are compared at once.
AT_ONCE = 1 << 20


def _png(data: bytes) -> np.ndarray:
    at, parts, head, palette = 8, [], None, None
    while at + 8 <= len(data):
        size, kind = struct.unpack(">I4s", data[at : at + 8])
        body = data[at + 8 : at + 8 + size]
        if kind == b"IHDR":
            head = struct.unpack(">IIBBBBB", body)
        elif kind == b"PLTE":
            palette = np.frombuffer(body, np.uint8).reshape(-1, 3)
        elif kind == b"IDAT":
            parts.append(body)
        at += size + 12
    w, h, depth, colour, _, _, laced = head
    if depth != 8 or laced:
        raise ValueError("only 8-bit PNG without interlace")
    channels = {0: 1, 2: 3, 3: 1, 4: 2, 6: 4}[colour]
    raw = np.frombuffer(zlib.decompress(b"".join(parts)), np.uint8).reshape(h, 1 + w * channels)
    out = np.zeros((h, w * channels), dtype=np.int32)
    above = np.zeros(w * channels, dtype=np.int32)
    for y in range(h):
        line, how = raw[y, 1:].astype(np.int32), raw[y, 0]
        if how == 2:
            line = (line + above) & 255
        elif how in (1, 3, 4):
            for x in range(len(line)):
                a = line[x - channels] if x >= channels else 0
                b, c = above[x], above[x - channels] if x >= channels else 0
                if how == 1:
                    guess = a
                elif how == 3:
                    guess = (a + b) // 2
                else:
                    p = a + b - c
                    da, db, dc = abs(p - a), abs(p - b), abs(p - c)
                    guess = a if da <= db and da <= dc else b if db <= dc else c
                line[x] = (line[x] + guess) & 255
        out[y] = above = line
    image = out.reshape(h, w, channels).astype(float)
    if colour == 3:
        image = palette[image[..., 0].astype(int)].astype(float)
    return image[..., :3].mean(axis=2) if channels >= 3 or colour == 3 else image[..., 0]


def decode(data: bytes) -> np.ndarray | None:
    """Grey values of a PNG, PGM, PPM or 24-bit BMP image; None if it is none of these."""
    try:
        if data[:8] == b"\x89PNG\r\n\x1a\n":
            return _png(data)
        if data[:2] in (b"P5", b"P6"):
            fields, at = [], 2
            while len(fields) < 3:
                if at >= len(data):
                    return None
                while data[at : at + 1].isspace() or data[at : at + 1] == b"#":
                    at = data.index(b"\n", at) + 1 if data[at : at + 1] == b"#" else at + 1
                end = at
                while end < len(data) and not data[end : end + 1].isspace():
                    end += 1
                fields.append(int(data[at:end]))
                at = end
            w, h, top = fields
            channels = 1 if data[:2] == b"P5" else 3
            kind = np.dtype(np.uint8) if top < 256 else np.dtype(">u2")
            flat = np.frombuffer(data, kind, w * h * channels, at + 1).astype(float) * (255.0 / top)
            image = flat.reshape(h, w, channels)
            return image.mean(axis=2)
        if data[:2] == b"BM":
            start, w, h = struct.unpack("<I", data[10:14])[0], *struct.unpack("<ii", data[18:26])
            if struct.unpack("<H", data[28:30])[0] != 24:
                return None
            stride = (w * 3 + 3) // 4 * 4
            rows = np.frombuffer(data, np.uint8, stride * abs(h), start).reshape(abs(h), stride)[:, : w * 3].reshape(abs(h), w, 3)
            return rows[:: -1 if h > 0 else 1].astype(float).mean(axis=2)
    except (ValueError, IndexError, struct.error, zlib.error, KeyError, TypeError):
        return None
    return None


def resize(image: np.ndarray, factor: float) -> np.ndarray:
    """Smaller by ``factor``, by a box of that size at each new pixel."""
    if factor == 1.0:
        return image
    h, w = max(1, int(image.shape[0] / factor)), max(1, int(image.shape[1] / factor))
    total = np.zeros((image.shape[0] + 1, image.shape[1] + 1))
    total[1:, 1:] = image.cumsum(0).cumsum(1)

    def edges(n: int, size: int):
        at = np.arange(n + 1) * factor
        low = np.minimum(at.astype(int), size)
        return low[:-1], np.maximum(np.minimum(np.ceil(at[1:]).astype(int), size), low[:-1] + 1)

    y0, y1 = edges(h, image.shape[0])
    x0, x1 = edges(w, image.shape[1])
    y1, x1 = np.minimum(y1, image.shape[0]), np.minimum(x1, image.shape[1])
    area = np.outer(y1 - y0, x1 - x0)
    return (total[np.ix_(y1, x1)] - total[np.ix_(y0, x1)] - total[np.ix_(y1, x0)] + total[np.ix_(y0, x0)]) / np.maximum(area, 1)


def _box(a: np.ndarray, r: int) -> np.ndarray:
    padded = np.pad(a, r, mode="edge")
    c = np.zeros((padded.shape[0] + 1, padded.shape[1] + 1))
    c[1:, 1:] = padded.cumsum(0).cumsum(1)
    k = 2 * r + 1
    return (c[k:, k:] - c[:-k, k:] - c[k:, :-k] + c[:-k, :-k]) / (k * k)


def _pattern() -> np.ndarray:
    """Fixed pairs of points in the patch, from a seeded draw."""
    rng = np.random.default_rng(20240101)
    points = rng.normal(0, RADIUS / 2.2, (BITS, 2, 2))
    return np.clip(points, -RADIUS, RADIUS)


PATTERN = _pattern()
_DISC = np.array([(y, x) for y in range(-RADIUS, RADIUS + 1) for x in range(-RADIUS, RADIUS + 1) if x * x + y * y <= RADIUS * RADIUS])


def _strongest(y: np.ndarray, x: np.ndarray, strength: np.ndarray) -> np.ndarray:
    """The strongest corners of every square of ``AREA`` pixels."""
    square = (y // AREA) * 65536 + x // AREA
    order = np.lexsort((x, y, -strength, square))
    first = np.flatnonzero(np.concatenate([[True], square[order][1:] != square[order][:-1]]))
    rank = np.arange(len(order)) - np.repeat(first, np.diff(np.append(first, len(order))))
    return order[rank < CORNERS_PER_AREA]


def describe(image: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(corners as x, y, angle, scale; descriptors as four 64-bit words each)."""
    corners, words, zoom = [], [], 1.0
    while True:
        level = resize(image, zoom)
        if min(level.shape) < LEAST_SIDE:
            break
        found, bits = _describe_level(level)
        if len(found):
            # x, y and scale in pixels of the whole image
            found[:, :2] *= zoom
            corners.append(np.concatenate([found, np.full((len(found), 1), zoom)], axis=1))
            words.append(bits)
        zoom *= SHRINK
    if not words:
        return np.zeros((0, 4)), np.zeros((0, 4), dtype=np.uint64)
    return np.concatenate(corners), np.concatenate(words)


def _describe_level(level: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Corners (x, y, angle) of one scale and their descriptors."""
    none = np.zeros((0, 3)), np.zeros((0, 4), dtype=np.uint64)
    smooth = _box(level, 1)
    gy, gx = np.gradient(smooth)
    xx, yy, xy = _box(gx * gx, 2), _box(gy * gy, 2), _box(gx * gy, 2)
    strength = xx * yy - xy * xy - 0.05 * (xx + yy) ** 2
    padded = np.pad(strength, 2, constant_values=-np.inf)
    h, w = strength.shape
    peak = np.full((h, w), -np.inf)
    for dy in range(5):
        for dx in range(5):
            if dy != 2 or dx != 2:
                np.maximum(peak, padded[dy : dy + h, dx : dx + w], out=peak)
    y, x = np.nonzero((strength > peak) & (strength > 1e-6))
    if not len(y):
        return none
    best = _strongest(y, x, strength[y, x])
    y, x = y[best], x[best]
    edge = np.pad(_box(smooth, 1), RADIUS + 4, mode="reflect" if min(h, w) > RADIUS + 4 else "edge")
    corners, words = [], []
    for at in range(0, len(y), 2048):
        cy, cx = y[at : at + 2048] + RADIUS + 4, x[at : at + 2048] + RADIUS + 4
        patch = edge[cy[:, None] + _DISC[:, 0], cx[:, None] + _DISC[:, 1]]
        patch = patch - patch.mean(axis=1, keepdims=True)
        angle = np.arctan2((patch * _DISC[:, 0]).sum(1), (patch * _DISC[:, 1]).sum(1))
        cos, sin = np.cos(angle)[:, None, None], np.sin(angle)[:, None, None]
        px, py = PATTERN[None, :, :, 0], PATTERN[None, :, :, 1]
        rx = np.clip(np.rint(cos * px - sin * py).astype(int), -RADIUS - 3, RADIUS + 3)
        ry = np.clip(np.rint(sin * px + cos * py).astype(int), -RADIUS - 3, RADIUS + 3)
        value = edge[cy[:, None, None] + ry, cx[:, None, None] + rx]
        words.append(np.packbits(value[:, :, 0] < value[:, :, 1], axis=1).view("<u8"))
        corners.append(np.stack([x[at : at + 2048] + 0.5, y[at : at + 2048] + 0.5, angle], axis=1))
    return np.concatenate(corners), np.concatenate(words)


def table_keys(words: np.ndarray) -> np.ndarray:
    """Each descriptor's entry in every table, numbered over all tables."""
    parts = words.view(f"<u{BITS // TABLES // 8}").reshape(len(words), TABLES).astype(U64)
    with np.errstate(over="ignore"):
        return mix64(parts + (np.arange(TABLES, dtype=U64) + U64(1)) * U64(0x9E3779B97F4A7C15)).view(np.int64)


def consensus(a: np.ndarray, b: np.ndarray, tolerance: float = 2.5) -> int:
    """Most matches that one similarity transform explains; matches are rows of corners."""
    n = len(a)
    if n < 2:
        return n
    za, zb = a[:, 0] + 1j * a[:, 1], b[:, 0] + 1j * b[:, 1]
    if n * (n - 1) // 2 <= TRIALS:
        i, j = np.triu_indices(n, 1)
    else:
        k = np.arange(TRIALS)
        i, j = k % n, (k % n + 1 + (k * 2654435761 >> 8) % (n - 1)) % n
    base = za[j] - za[i]
    ok = np.abs(base) > 4
    i, j, base = i[ok], j[ok], base[ok]
    if not len(i):
        return 1
    turn = (zb[j] - zb[i]) / base
    ok = (np.abs(turn) > 0.3) & (np.abs(turn) < 3.3)
    i, turn = i[ok], turn[ok]
    if not len(i):
        return 1
    best = 0
    for at in range(0, len(i), 512):
        t, k = turn[at : at + 512], i[at : at + 512]
        moved = t[:, None] * (za[None, :] - za[k][:, None]) + zb[k][:, None]
        near = np.abs(moved - zb[None, :]) <= tolerance * np.maximum(1, b[:, -1])[None, :]
        # a corner of the other image counts once
        best = max(best, int(near.sum(axis=1).max()))
    return best


def matched(wa: np.ndarray, wb: np.ndarray) -> np.ndarray:
    """Rows (i, j) of descriptors that are each other's nearest within ``FAR_BITS``."""
    if not len(wa) or not len(wb):
        return np.zeros((0, 2), dtype=np.int64)
    to_b, least = np.empty(len(wa), dtype=np.int64), np.empty(len(wa), dtype=np.int64)
    to_a, best = np.zeros(len(wb), dtype=np.int64), np.full(len(wb), BITS + 1)
    step = max(1, AT_ONCE // len(wb))
    for at in range(0, len(wa), step):
        far = np.bitwise_count(wa[at : at + step, None, :] ^ wb[None, :, :]).sum(axis=2, dtype=np.int64)
        to_b[at : at + step] = far.argmin(axis=1)
        least[at : at + step] = far.min(axis=1)
        nearer = far.min(axis=0) < best
        to_a[nearer] = at + far.argmin(axis=0)[nearer]
        best = np.minimum(best, far.min(axis=0))
    i = np.flatnonzero((to_a[to_b] == np.arange(len(wa))) & (least <= FAR_BITS))
    return np.stack([i, to_b[i]], axis=1)


FEATURES = "image_id long, pixels binary, n_corners int, corners binary, words binary"


def features(images: DataFrame, column: str = "image") -> DataFrame:
    """image_id, a digest of the pixels, corners (x, y, scale) and descriptors."""

    def work(batch: pa.RecordBatch) -> Iterator[pa.RecordBatch]:
        digests, counts, corners, words = [], [], [], []
        for data in batch.column(1).to_pylist():
            image = decode(data) if data else None
            if image is None or not image.size:
                digests.append(None)
                c, w = np.zeros((0, 4)), np.zeros((0, 4), dtype=np.uint64)
            else:
                digests.append(hashlib.blake2b(np.rint(image).astype(np.uint8).tobytes() + str(image.shape).encode(), digest_size=16).digest())
                c, w = describe(image)
            counts.append(len(c))
            corners.append(c[:, [0, 1, 3]].astype("<f4").tobytes())
            words.append(w.tobytes())
        arrays = [batch.column(0), pa.array(digests, pa.binary()), pa.array(counts, pa.int32()), pa.array(corners, pa.binary()), pa.array(words, pa.binary())]
        yield pa.RecordBatch.from_arrays(arrays, ["image_id", "pixels", "n_corners", "corners", "words"])

    return arrow_map(images.select(F.col("image_id").cast("long"), F.col(column)), work, FEATURES)


def _entries(batch: pa.RecordBatch) -> Iterator[pa.RecordBatch]:
    """A row for each table entry of each class."""
    reps, keys = [], []
    for rep, raw in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
        own = np.unique(table_keys(np.frombuffer(raw, "<u8").reshape(-1, 4)))
        reps.append(np.full(own.size, rep))
        keys.append(own)
    if reps:
        yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(reps), pa.int64()), pa.array(np.concatenate(keys), pa.int64())], ["rep", "key"])


NEAR = ("w0", "w1", "w2", "w3")


def _shared(found: DataFrame) -> DataFrame:
    """key, rep and the descriptor (as NEAR) of the entries that several classes share."""
    beside = Window.partitionBy("key").orderBy("rep")
    entries = arrow_map(found.select("rep", "words"), _entries, "rep long, key long")
    entries = entries.select("key", "rep", F.lag("rep").over(beside).alias("before"), F.lead("rep").over(beside).alias("after"))
    shared = entries.where("before is not null or after is not null")
    named = shared.groupBy("rep").agg(F.collect_list("key").alias("keys")).select(F.col("rep").alias("_rep"), "keys")
    held = found.select("rep", "words").join(named, F.col("rep") == F.col("_rep")).select("rep", "words", "keys")

    def described(batch: pa.RecordBatch) -> Iterator[pa.RecordBatch]:
        reps, keys, words = [], [], []
        for rep, raw, own in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), batch.column(2), strict=True):
            word = np.frombuffer(raw, "<i8").reshape(-1, BITS // 64)
            every = table_keys(word.view("<u8"))
            at, _ = np.nonzero(on := np.isin(every, own.values.to_numpy()))
            reps.append(np.full(len(at), rep))
            keys.append(every[on])
            words.append(word[at])
        if reps:
            flat = [np.concatenate(reps), np.concatenate(keys), *np.concatenate(words).T]
            yield pa.RecordBatch.from_arrays([pa.array(x, pa.int64()) for x in flat], ["rep", "key", *NEAR])

    return keep(arrow_map(held, described, "rep long, key long, " + ", ".join(f"{w} long" for w in NEAR)))


def _near(one: str, two: str) -> Column:
    """Whether two descriptors are a match by themselves."""
    return sum((F.bit_count(F.col(one + w).bitwiseXOR(F.col(two + w))) for w in NEAR), F.lit(0)) <= FAR_BITS


def _alike(ca: bytes, wa: bytes, cb: bytes, wb: bytes) -> int:
    """Matches of two classes that obey one transform; 0 where they are too few for a link."""
    index = matched(*(np.frombuffer(w, "<u8").reshape(-1, 4) for w in (wa, wb)))
    if len(index) < LEAST_INLIERS:
        return 0
    one, two = (np.frombuffer(c, "<f4").reshape(-1, 3).astype(float) for c in (ca, cb))
    inliers = consensus(one[index[:, 0]], two[index[:, 1]])
    return inliers if inliers >= LEAST_INLIERS else 0


LINKS = "u long, v long"


def _as_links(rows: list[tuple[int, int]]) -> pa.RecordBatch:
    columns = list(zip(*rows, strict=True)) or [(), ()]
    return pa.RecordBatch.from_arrays([pa.array(x, pa.int64()) for x in columns], ["u", "v"])


def _compared(pairs: DataFrame, found: DataFrame) -> DataFrame:
    """Links among pairs (a, b) of classes, a < b, whose descriptors match by one transform."""
    left = found.select(F.col("rep").alias("ra"), F.col("corners").alias("ca"), F.col("words").alias("wa"))
    right = found.select(F.col("rep").alias("rb"), F.col("corners").alias("cb"), F.col("words").alias("wb"))
    pairs = small(pairs)
    # few pairs go to the pictures of one side, and those to the pictures of the other
    one = left.join(pairs, F.col("a") == F.col("ra")).select("a", "b", "ca", "wa")
    both = one.join(right.join(small(keep(pairs.select(F.col("b").alias("_b")).distinct())), F.col("rb") == F.col("_b"), "left_semi"), F.col("b") == F.col("rb"))

    def work(batch: pa.RecordBatch) -> Iterator[pa.RecordBatch]:
        rows = zip(*(batch.column(k).to_pylist() for k in range(6)), strict=True)
        yield _as_links([(b, a) for a, b, ca, wa, cb, wb in rows if _alike(ca, wa, cb, wb)])

    return arrow_map(both.select("a", "b", "ca", "wa", "cb", "wb"), work, LINKS)


def _open_members(shared: DataFrame, links: DataFrame) -> DataFrame:
    """``shared`` with root and size: members of the entries whose classes are not all connected by ``links``, and how many an entry has."""
    comps = keep(components(links))
    named = shared.select("key", "rep", *NEAR).join(small(comps), F.col("rep") == F.col("node"), "left")
    named = named.select("key", "rep", *NEAR, F.coalesce("root", "rep").alias("root"))
    several = named.groupBy("key").agg(F.min("root").alias("low"), F.max("root").alias("high"), F.count(F.lit(1)).alias("size")).where("low < high")
    several = several.select(F.col("key").alias("open"), "size")
    return named.join(several, F.col("key") == F.col("open")).drop("open")


def _cell_pairs(table: pa.Table, most: int | None) -> pa.Table:
    """Pairs of a cell from different components that match by a descriptor each; ``most`` of two components, if given."""
    rep, root, side = (table.column(k).to_numpy() for k in ("rep", "root", "side"))
    words = np.stack([table.column(w).to_numpy() for w in NEAR], axis=1)
    two = table.column("x")[0].as_py() != table.column("y")[0].as_py()
    found, step = [np.zeros((0, 4), dtype=np.int64)], max(1, AT_ONCE // len(rep))
    for at in range(0, len(rep), step):
        one = slice(at, at + step)
        on = (rep[one, None] < rep[None]) & (root[one, None] != root[None])
        if two:
            on &= side[one, None] != side[None]
        i, j = np.nonzero(on)
        near = np.bitwise_count(words[i + at] ^ words[j]).sum(axis=1, dtype=np.int64) <= FAR_BITS
        i, j = i[near] + at, j[near]
        found.append(np.stack([np.minimum(root[i], root[j]), np.maximum(root[i], root[j]), rep[i], rep[j]], axis=1))
    pairs = np.unique(np.concatenate(found), axis=0)
    if most is not None and len(pairs):
        first = np.flatnonzero(np.concatenate([[True], (pairs[1:, :2] != pairs[:-1, :2]).any(axis=1)]))
        pairs = pairs[np.arange(len(pairs)) - np.repeat(first, np.diff(np.append(first, len(pairs)))) < most]
    return pa.table({"a": pairs[:, 2], "b": pairs[:, 3]})


def _cells(crowded: DataFrame, most: int | None = None) -> DataFrame:
    """Pairs (a, b) of different components that match in a crowded entry (key, rep, root, NEAR).

    An entry's members are dealt into chunks of about ``CELL`` classes, and a
    task takes two chunks. Pairs within the entry's largest component need no
    task. Members bring the entry's descriptor and not their picture.
    """
    sizes = crowded.groupBy("key", "root").agg(F.count(F.lit(1)).alias("m")).groupBy("key")
    sizes = sizes.agg(F.max(F.struct("m", "root")).alias("big"), F.sum("m").alias("n"))
    chunks = lambda n: F.ceil(n / CELL).cast("int")
    sizes = sizes.select(F.col("key").alias("k2"), F.col("big.root").alias("big"), chunks(F.col("n") - F.col("big.m")).alias("q"), chunks(F.col("big.m")).alias("p"))
    rows = crowded.join(sizes, F.col("key") == F.col("k2"))
    apart = F.xxhash64("rep", "key")
    rows = rows.withColumn("side", F.when(F.col("root") == F.col("big"), -1 - F.pmod(apart, "p")).otherwise(F.pmod(apart, "q")).cast("int"))
    others, largest = F.sequence(F.lit(0), F.col("q") - 1), F.sequence(F.lit(-1), -F.col("p"))
    cell = lambda x, y: F.struct(x.alias("x"), y.alias("y"))
    of_others = F.concat(F.transform(others, lambda j: cell(F.least("side", j), F.greatest("side", j))), F.transform(largest, lambda j: cell(F.col("side"), j)))
    rows = rows.withColumn("cell", F.explode(F.when(F.col("side") < 0, F.transform(others, lambda j: cell(j, F.col("side")))).otherwise(of_others)))
    rows = rows.select("key", F.col("cell.x").alias("x"), F.col("cell.y").alias("y"), "rep", "root", "side", *NEAR)
    return rows.groupBy("key", "x", "y").applyInArrow(lambda table: _cell_pairs(table, most), "a long, b long").distinct()


def _all_links(found: DataFrame) -> DataFrame:
    """Links that connect all classes which share an entry and match by one transform.

    The first turn folds copies. Entries that are still open then and have few
    members are settled by all their pairs at once; further turns are for the others.
    """
    shared = _shared(found)
    links = shared.sparkSession.createDataFrame([], LINKS)
    tried = shared.sparkSession.createDataFrame([], "ta long, tb long")
    at_once = max(AT_LEAST, PER_CLASS * found.count())

    def settle(pairs: DataFrame) -> None:
        nonlocal links, tried
        pairs = keep(pairs.join(tried, (F.col("a") == F.col("ta")) & (F.col("b") == F.col("tb")), "left_anti"))
        parts = max(1, -(-pairs.count() // at_once))
        for k in range(parts):
            # all pairs of one b are in one part, so that its picture travels once
            part = pairs.where(F.pmod(F.xxhash64("b"), F.lit(parts)) == k) if parts > 1 else pairs
            links = keep(links.unionByName(_compared(part, found)).distinct())
        tried = tried.unionByName(pairs.toDF("ta", "tb"))

    def to_hubs(rows: DataFrame, turn: int) -> DataFrame:
        """Each class and one hub: of the hubs of its entries the first by a hash that changes with the turn."""
        rank = F.xxhash64("rep", F.lit(turn)) if turn else F.col("rep")
        hubs = rows.groupBy("key").agg(F.min(F.struct(rank.alias("h"), "rep", "root", *NEAR)).alias("hub"))
        met = rows.join(hubs.select(F.col("key").alias("k2"), "hub"), F.col("key") == F.col("k2")).where("root != hub.root")
        one = met.where(_near("", "hub.")).groupBy("rep").agg(F.min("hub").alias("hub"))
        return one.select(F.least("rep", "hub.rep").alias("a"), F.greatest("rep", "hub.rep").alias("b")).distinct()

    settle(to_hubs(shared.withColumn("root", F.col("rep")), 0))
    rows = keep(_open_members(shared, links))
    few, many = rows.where(F.col("size") <= FEW), rows.where(F.col("size") > FEW)
    other = few.select(F.col("key").alias("k3"), F.col("rep").alias("b"), F.col("root").alias("root_b"), *[F.col(w).alias("b" + w) for w in NEAR])
    pairs = few.join(other, (F.col("key") == F.col("k3")) & (F.col("rep") < F.col("b")) & (F.col("root") != F.col("root_b")))
    settle(pairs.where(_near("", "b")).select(F.col("rep").alias("a"), "b").distinct())
    many = keep(_open_members(many, links))
    for turn in range(1, TURNS):
        if _easy(many):
            break
        settle(to_hubs(many, turn))
        many = keep(_open_members(many, links))
    if not _easy(many):
        # what the turns have left in parts: some pairs of every two components before all pairs
        settle(_cells(many, TRIED))
        many = keep(_open_members(many, links))
    if not many.isEmpty():
        settle(_cells(many))
    return links


def _easy(rows: DataFrame) -> bool:
    """Whether open entries have so few pairs of members that they need no more folding."""
    return (rows.agg(F.sum("size").alias("n")).first()["n"] or 0) <= EASY


def group(images: DataFrame, column: str = "image") -> DataFrame:
    """image_id, class_id, class_size, n_corners and decoded for every row of ``images`` (image_id, binary column).

    class_id is the smallest id among an image's copies, itself included;
    class_size counts the ids of its class. Null, empty and unreadable images
    are groups of their own. Images without corners group by equal pixels
    only. A row without id has a null class. Rows that share an id count as
    one image of the smallest pixel digest. Other columns are not read. No
    rows give no rows.
    """
    with shuffles_dropped(images.sparkSession):
        return _grouped(images, column)


def _grouped(images: DataFrame, column: str) -> DataFrame:
    every = keep(features(images, column))
    known = every.where("pixels is not null and image_id is not null")
    ids = known.groupBy("image_id").agg(F.min("pixels").alias("pixels"), F.count(F.lit(1)).alias("times"))
    classes = ids.groupBy("pixels").agg(F.min("image_id").alias("rep"), F.count(F.lit(1)).alias("ids"))
    named = keep(ids.join(classes, "pixels").select("image_id", "pixels", "rep", "times", "ids"))
    reps = keep(named.where("image_id = rep").select("rep", F.col("pixels").alias("_pixels"), "times"))
    found = known.join(small(reps), (F.col("image_id") == F.col("rep")) & (F.col("pixels") == F.col("_pixels")))
    if not reps.where("times > 1").isEmpty():
        found = keep(found.dropDuplicates(["rep"]))
    found = found.select("rep", "corners", "words")
    comps = components(_all_links(found))
    placed = named.join(comps, F.col("rep") == F.col("node"), "left").select(
        F.col("image_id").alias("_id"), F.coalesce("root", "rep").alias("class_id"), "rep", "ids"
    )
    placed = keep(placed)
    sizes = placed.where(F.col("_id") == F.col("rep")).groupBy(F.col("class_id").alias("_class")).agg(F.sum("ids").alias("class_size"))
    placed = placed.join(sizes, F.col("class_id") == F.col("_class")).select("_id", "class_id", "class_size")
    return (
        every.select("image_id", "n_corners", F.col("pixels").isNotNull().alias("decoded"))
        .join(placed, F.col("image_id") == F.col("_id"), "left")
        .select("image_id", F.coalesce("class_id", "image_id").alias("class_id"), F.coalesce("class_size", F.lit(1)).cast("long").alias("class_size"), "n_corners", "decoded")
    )


def to_pgm(image: np.ndarray) -> bytes:
    grey = np.clip(np.rint(image), 0, 255).astype(np.uint8)
    return f"P5\n{grey.shape[1]} {grey.shape[0]}\n255\n".encode() + grey.tobytes()


SIDE, MODES = 72, 12
_WAVES = np.cos(np.pi * (np.arange(SIDE)[:, None] + 0.5) * np.arange(1, MODES + 1)[None, :] * 1.35 / SIDE)
#: Spreads 64 numbers over all waves; fine waves are damped.
_SPREAD = np.random.default_rng(77).standard_normal((MODES * MODES, 64)) / 8
_DAMP = 1 / (1 + 0.1 * (np.arange(1, MODES + 1)[:, None] + np.arange(1, MODES + 1)[None, :]))


def picture(vector: np.ndarray) -> np.ndarray:
    """A textured picture whose wave weights follow from a vector of 64 numbers."""
    weights = (_SPREAD @ np.resize(np.nan_to_num(vector), 64)).reshape(MODES, MODES) * _DAMP
    image = _WAVES @ weights @ _WAVES.T
    spread = image.std()
    return np.clip(128 + 52 * (image - image.mean()) / spread, 0, 255) if spread > 0 else np.full((SIDE, SIDE), 128.0)


def edited(image: np.ndarray, number: int) -> np.ndarray:
    """A cropped, dimmed and slightly noisy copy; what exactly follows from ``number``."""
    top, left = 3 + number % 7, 2 + number // 7 % 9
    part = image[top : top + 58, left : left + 60]
    noise = np.random.default_rng(number).integers(-2, 3, part.shape)
    return part * (0.75 + 0.05 * (number % 5)) + 10 + noise


def pictures(vectors: DataFrame, every: int = 5) -> DataFrame:
    """A media table from vectors (vec_id, embedding): image_id, vec_id, copy and image.

    Each vector gives a picture with the id 2 * vec_id, and each
    ``every``-th an edited copy with the next id.
    """

    def work(batch: pa.RecordBatch) -> Iterator[pa.RecordBatch]:
        out: tuple[list, ...] = ([], [], [], [])
        for vec_id, vector in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
            if vec_id is None or vector is None:
                row = (None if vec_id is None else 2 * vec_id, vec_id, False, None)
                for column, value in zip(out, row, strict=True):
                    column.append(value)
                continue
            image = picture(np.array([x if x is not None else 0.0 for x in vector] or [0.0]))
            rows = [(2 * vec_id, vec_id, False, to_pgm(image))]
            if vec_id % every == 0:
                rows.append((2 * vec_id + 1, vec_id, True, to_pgm(edited(image, vec_id // every))))
            for row in rows:
                for column, value in zip(out, row, strict=True):
                    column.append(value)
        kinds = (pa.int64(), pa.int64(), pa.bool_(), pa.binary())
        yield pa.RecordBatch.from_arrays([pa.array(x, k) for x, k in zip(out, kinds, strict=True)], ["image_id", "vec_id", "copy", "image"])

    return arrow_map(vectors.select(F.col("vec_id").cast("long"), "embedding"), work, "image_id long, vec_id long, copy boolean, image binary")
