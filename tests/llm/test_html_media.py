import random
import re
import struct
import time
import zlib
from html.parser import HTMLParser
from pathlib import Path

import numpy as np
import pyarrow as pa
import pytest

from viewgap.llm import html_text, media
from viewgap.llm.common import DROP_SHUFFLES
from viewgap.llm.html_text import visible_text

CASES = {
    "<p>a<p>b": "a\n\nb",
    "<ul><li>a<li>b<ul><li>c</ul></ul>": "- a\n- b\n  - c",
    "<ol start=3><li>x<li value=7>y<li>z</ol>": "3. x\n7. y\n8. z",
    "<table><tr><th>Name<th>N<tr><td>alpha beta<td>1</table>": "Name        N\nalpha beta  1",
    "<table><tr><td colspan=2>wide cell<tr><td>a<td>b</table>": "wide cell\na  b",
    "<table><tr><td rowspan=2>r<td>x<tr><td>y</table>": "r  x\n   y",
    "<table><tr><td>a<br>b<td>c</table>": "a  c\nb",
    "<table><td>loose<tr><td>n</table>": "loose\nn",
    "a<br>b<br><br>c": "a\nb\n\nc",
    "<div>a</div><div>b</div>": "a\nb",
    "x<div hidden>no</div><span style='Display : none'>no</span><p style='visibility:hidden'>no</p>y": "x\n\ny",
    "<script>if (a < b) document.write('<p>no</p>')</script>t<style>p{}</style>": "t",
    "<head><title>T &amp; U</title><meta charset=x></head><body>b": "b",
    "<pre>\n a\n  b</pre>": " a\n  b",
    "<blockquote>q<p>w</blockquote>": "> q\n>\n> w",
    "<dl><dt>T<dd>D<dt>U<dd>E</dl>": "T\n  D\nU\n  E",
    "&lt;tag&gt; &copy; &#233; &nosuch;": "<tag> © é &nosuch;",
    "a <b>b</b><i> c</i> d": "a b c d",
    "<!-- no -->yes<!-- open": "yes",
    "1 < 2 and 3 > 2": "1 < 2 and 3 > 2",
    "": "",
    "plain text": "plain text",
    "<p>unclosed <b>bold<p>next": "unclosed bold\n\nnext",
    "<template>no</template><noscript>no</noscript>ok": "ok",
    "a<textarea>\ntyped &amp; <b>\n kept</textarea>b": "a\ntyped & <b>\n kept\nb",
    "<h1>H</h1>t<hr>u": "H\n\nt\n\n---\n\nu",
    "<input type=submit value=Go><input type=hidden value=no>": "Go",
    "<td>cell alone</td>": "cell alone",
    "</p>after": "after",
    "<a title='>'>link</a>": "link",
}


@pytest.mark.parametrize("html", CASES)
def test_layout(html):
    assert visible_text(html)[0].strip("\n") == CASES[html]


SHOWN = {
    "a <select><option>one<option selected>two</select> b": "a two b",
    "<select><option>one<option>two</select>": "one",
    "<select multiple><optgroup label=G><option>one<option>two</select>x": "G\none\ntwo\nx",
    "<select size=2><option label=L>one<option hidden>no<option>two</select>": "L\ntwo",
    "see <svg width=9><title>no</title><defs><text>no</text></defs><g><text>A</text> <text>B<tspan>c</tspan></text></g></svg>.": "see A Bc .",
    "<math><mi>x</mi><mo>=</mo><mfrac><mn>1</mn><mn>2</mn></mfrac><annotation>no</annotation></math>": "x=1/2",
}


@pytest.mark.parametrize("html", SHOWN)
def test_menus_drawings_and_formulas_are_read(html):
    assert visible_text(html)[0] == SHOWN[html]


def test_title_and_depth_and_broken_pages():
    assert visible_text("<title> A\n B </title>x") == ("x", "A B")
    assert visible_text("<div>" * 5000 + "deep")[0].strip() == "deep"
    assert "deep" in visible_text("<table><tr><td>" * 500 + "deep")[0]
    rng = random.Random(0)
    page = "<html><body><table><tr><td>a</td></tr></table><ul><li>b</ul><p>c</body></html>"
    for _ in range(300):
        cut = list(page)
        for _ in range(rng.randrange(1, 6)):
            cut[rng.randrange(len(cut))] = rng.choice("<>/\"' a&")
        visible_text("".join(cut))


@pytest.mark.parametrize("depth", [20, 200, 1000, 20000])
def test_hidden_text_stays_hidden_at_any_depth(depth):
    page = "<div>" * depth + "<div hidden>no<p>no</p></div><span style='display:none'>no<i>no</i></span><p>one<p>two" + "</div>" * depth + "<script>no</script>after<b> it</b>"
    assert visible_text(page)[0].split() == ["one", "two", "after", "it"]
    assert visible_text("<b hidden>" + "<i>" * depth + "no" + "</i>" * depth + "</b>yes")[0] == "yes"


class Plain(HTMLParser):
    """An independent reading: words outside of what is never shown."""

    OFF = {"script", "style", "template", "noscript", "title", "head", "iframe", "object", "video", "audio", "canvas", "datalist"}
    EMPTY = {"area", "base", "br", "col", "embed", "hr", "img", "input", "link", "meta", "source", "track", "wbr"}

    def __init__(self):
        super().__init__(convert_charrefs=True)
        self.stack, self.words = [], []

    def handle_starttag(self, tag, attrs):
        a = dict(attrs)
        if tag == "body" and "head" in [t for t, _ in self.stack]:
            self.stack = [x for x in self.stack if x[0] == "html"]
        if tag in self.EMPTY:
            return
        style = re.sub(r"\s", "", (a.get("style") or "").lower())
        off = tag in self.OFF or "hidden" in a or "display:none" in style or "visibility:hidden" in style
        # an open paragraph, item or cell ends with the next one; what ended is not hidden any more
        while self.stack and self.stack[-1][0] == tag and tag in ("p", "li", "td", "th", "tr", "dt", "dd", "option"):
            self.stack.pop()
        self.stack.append((tag, off))

    def handle_endtag(self, tag):
        if tag in [t for t, _ in self.stack]:
            while self.stack.pop()[0] != tag:
                pass

    def handle_data(self, data):
        if not any(off for _, off in self.stack):
            self.words += re.findall(r"[^\W\d_]+", data)


def test_all_words_of_all_pages_like_an_independent_reader():
    import pyarrow.parquet as pq

    pages = pq.read_table("/root/testdata/sf0.01/pages.parquet")["html"].to_pylist()
    wrong = []
    for n, page in enumerate(pages):
        plain = Plain()
        plain.feed(page or "")
        plain.close()
        got = re.findall(r"[^\W\d_]+", visible_text(page)[0])
        if sorted(got) != sorted(plain.words):
            wrong.append(n)
    assert len(pages) >= 250 and not wrong


def test_extract_keeps_rows_and_columns(spark):
    rows = spark.createDataFrame([(1, "<p>a", "t"), (2, None, "t"), (3, "", "t"), (1, "<p>a", "t")], "page_id long, html string, title string")
    got = html_text.extract(rows)
    assert got.columns == ["page_id", "html", "text", "title", "n_lines"]
    assert sorted((r.page_id, r.text, r.title, r.n_lines) for r in got.collect()) == [(1, "a", "", 1), (1, "a", "", 1), (2, "", "", 0), (3, "", "", 0)]
    assert html_text.extract(rows.limit(0)).count() == 0


def png(image, how):
    h, w = image.shape
    raw, above = b"", np.zeros(w, int)
    for row in image.astype(int):
        if how == 0:
            line = row
        elif how == 1:
            line = row - np.concatenate([[0], row[:-1]])
        else:
            line = row - above
        raw += bytes([how]) + (line % 256).astype(np.uint8).tobytes()
        above = row
    part = lambda k, b: struct.pack(">I", len(b)) + k + b + struct.pack(">I", zlib.crc32(k + b))
    return b"\x89PNG\r\n\x1a\n" + part(b"IHDR", struct.pack(">IIBBBBB", w, h, 8, 0, 0, 0, 0)) + part(b"IDAT", zlib.compress(raw)) + part(b"IEND", b"")


def test_decoders_agree():
    image = np.rint(media.picture(np.random.default_rng(0).standard_normal(64)))
    assert (media.decode(media.to_pgm(image)) == image).all()
    for how in (0, 1, 2):
        assert (media.decode(png(image, how)) == image).all()
    for bad in (b"", b"P5", b"P5 9 9 255 x", b"\x89PNG\r\n\x1a\n", b"BM", b"junk"):
        assert media.decode(bad) is None


def all_pairs(images):
    """Brute force: every two images by full descriptor matching."""
    found = {k: media.describe(media.decode(v)) for k, v in images.items()}
    out = set()
    for i in found:
        for j in found:
            if i < j:
                m = media.matched(found[i][1], found[j][1])
                if len(m) >= media.LEAST_INLIERS and media.consensus(found[i][0][m[:, 0]], found[j][0][m[:, 1]]) >= media.LEAST_INLIERS:
                    out.add((i, j))
    return out


def test_copies_are_found_like_by_brute_force(spark):
    rng = np.random.default_rng(5)
    images = {}
    for k in range(40):
        image = media.picture(rng.standard_normal(64))
        images[2 * k] = media.to_pgm(image)
        if k % 2 == 0:
            images[2 * k + 1] = media.to_pgm(media.edited(image, k))
    rows = [(i, bytearray(b)) for i, b in images.items()] + [(500, bytearray(images[0])), (501, None), (502, bytearray(b"bad")), (None, bytearray(images[2])), (500, bytearray(images[0]))]
    got = media.group(spark.createDataFrame(rows, "image_id long, image binary")).collect()
    assert len(got) == len(rows)
    own = {r.image_id: r.class_id for r in got}
    assert own[500] == own[0] == 0 and own[501] == 501 and own[502] == 502 and own[None] is None
    brute = all_pairs(images)
    together = {(i, j) for i, j in brute if own[i] == own[j]}
    assert len(together) >= 0.9 * len(brute) > 0
    copies = [(2 * k, 2 * k + 1) for k in range(0, 40, 2)]
    assert np.mean([own[i] == own[j] for i, j in copies]) >= 0.85
    assert all(own[i] == i for i in range(2, 80, 4))
    assert media.group(spark.createDataFrame([], "image_id long, image binary")).count() == 0


def test_copies_of_one_picture_are_one_class(spark):
    image = media.picture(np.random.default_rng(9).standard_normal(64))
    rows = []
    for k in range(12):
        part = image.copy()
        part[0, k] += 9 if part[0, k] < 128 else -9
        rows.append((k, bytearray(media.to_pgm(part))))
    rows.append((20, rows[3][1]))
    got = media.group(spark.createDataFrame(rows, "image_id long, image binary")).collect()
    assert {(r.class_id, r.class_size) for r in got} == {(0, 13)}


def crowded_groups(spark, images):
    rows = [(k, bytearray(media.to_pgm(x))) for k, x in enumerate(images)]
    got = media.group(spark.createDataFrame(rows, "image_id long, image binary").repartition(4)).collect()
    return {r.image_id: r.class_id for r in got}


def shares_entry(one, two):
    """Whether a descriptor of each agrees in one table and is near the other as a whole."""
    if not len(one) or not len(two):
        return False
    met = (media.table_keys(one)[:, None, :] == media.table_keys(two)[None, :, :]).any(axis=2)
    return bool((met & (np.bitwise_count(one[:, None, :] ^ two[None, :, :]).sum(axis=2) <= media.FAR_BITS)).any())


def roots_of(images):
    """Components by brute force over all pairs that share a table entry."""
    found = [media.describe(np.clip(np.rint(x), 0, 255)) for x in images]
    root = list(range(len(images)))
    for j in range(len(images)):
        for i in range(j):
            if not shares_entry(found[i][1], found[j][1]):
                continue
            m = media.matched(found[i][1], found[j][1])
            if len(m) >= media.LEAST_INLIERS and media.consensus(found[i][0][m[:, 0]], found[j][0][m[:, 1]]) >= media.LEAST_INLIERS:
                a, b = sorted((root[i], root[j]))
                root = [a if x == b else x for x in root]
    return dict(enumerate(root))


def test_many_edited_copies_are_grouped_like_by_brute_force(spark):
    image = media.picture(np.random.default_rng(31).standard_normal(64))
    images = [media.edited(image, k) for k in range(100)]
    assert crowded_groups(spark, images) == roots_of(images)


def test_shared_logo_does_not_hide_copies(spark, monkeypatch):
    rng = np.random.default_rng(41)
    logo = media.picture(rng.standard_normal(64))[:30, :30]
    pictures = [media.picture(rng.standard_normal(64)) for _ in range(40)]
    images = []
    for k, x in enumerate(pictures + pictures[:20]):
        part = x.copy()
        part[:30, :30] = logo
        # the second 20 are copies with other noise
        images.append(part + (np.random.default_rng(k).integers(-4, 5, part.shape) if k >= 40 else 0))
    want = roots_of(images)
    assert crowded_groups(spark, images) == want
    monkeypatch.setattr(media, "CELL", 4)
    monkeypatch.setattr(media, "TURNS", 1)
    assert crowded_groups(spark, images) == want


@pytest.mark.parametrize("easy", [0, 1 << 20])
def test_crowded_entries_bring_no_pictures_and_few_pairs(spark, monkeypatch, easy):
    """Near copies beside pictures that share a logo: the groups of brute force from light rows."""
    rng = np.random.default_rng(43)
    logo, one = media.picture(rng.standard_normal(64))[:30, :30], media.picture(rng.standard_normal(64))
    images = []
    for k in range(50):
        part = one.copy() if k < 30 else media.picture(rng.standard_normal(64))
        part[:30, :30] = logo
        images.append(part + (rng.integers(-4, 5, part.shape) if k < 30 else 0))
    compared, kinds, real = [], [], media._cells
    monkeypatch.setattr(media, "FEW", 2)
    monkeypatch.setattr(media, "CELL", 8)
    monkeypatch.setattr(media, "EASY", easy)
    monkeypatch.setattr(media, "_cells", lambda rows, *a: kinds.append(rows.dtypes) or real(rows, *a))
    seen = media._compared
    monkeypatch.setattr(media, "_compared", lambda pairs, found: compared.append(pairs.count()) or seen(pairs, found))
    assert crowded_groups(spark, images) == roots_of(images)
    assert kinds and all(kind in ("bigint", "int") for row in kinds for _, kind in row)
    # 30 copies and 20 others have 1,225 pairs; the copies' own 435 are not all compared
    assert 0 < sum(compared) <= 1225 - 300


def shuffle_files(spark):
    dirs = spark._jvm.org.apache.spark.SparkEnv.get().blockManager().diskBlockManager().localDirsString()
    return {f for d in dirs for f in Path(d).rglob("shuffle_*.data")}


def test_pairs_are_compared_in_parts_that_leave_no_shuffle_files(spark, monkeypatch):
    """Chance pairs each bring a picture: they go in parts, and a part's files go with it."""
    rng = np.random.default_rng(47)
    logo, one = media.picture(rng.standard_normal(64))[:30, :30], media.picture(rng.standard_normal(64))
    images = []
    for k in range(24):
        part = one.copy() if k < 6 else media.picture(rng.standard_normal(64))
        part[:30, :30] = logo
        images.append(part + (rng.integers(-4, 5, part.shape) if k < 6 else 0))
    want, parts, real = roots_of(images), [], media._compared
    monkeypatch.setattr(media, "_compared", lambda pairs, found: parts.append({(r.a, r.b) for r in pairs.collect()}) or real(pairs, found))
    assert crowded_groups(spark, images) == want
    whole = parts[:]
    assert max(map(len, whole)) > 72
    parts.clear()
    monkeypatch.setattr(media, "AT_LEAST", 1)
    rows = [(k, bytearray(media.to_pgm(x))) for k, x in enumerate(images)]
    frame, before = spark.createDataFrame(rows, "image_id long, image binary").repartition(4), shuffle_files(spark)
    got = media.group(frame)
    for _ in range(40):
        if not (left := shuffle_files(spark) - before):
            break
        time.sleep(0.25)
    assert not left
    assert spark.conf.get(DROP_SHUFFLES) == "false"
    assert {r.image_id: r.class_id for r in got.collect()} == want
    # the same pairs, each once, in parts of about a pair for each class
    assert len(parts) > len(whole) and max(map(len, parts)) < max(map(len, whole))
    assert sorted(x for p in parts for x in p) == sorted(x for p in whole for x in p)


def test_cell_pairs_are_those_that_match_by_a_descriptor():
    rng = np.random.default_rng(3)
    n = 40
    words = rng.integers(0, 4, (n, 4)) * np.array([0, 1 << 20, (1 << 60) - 1, 1])
    rep, root = rng.permutation(n), rng.integers(0, 5, n)
    rows = pa.table({"x": [0] * n, "y": [0] * n, "rep": rep, "root": root, "side": [0] * n, **dict(zip(media.NEAR, words.T, strict=True))})
    far = np.bitwise_count(words[:, None] ^ words[None]).sum(axis=2)
    want = {(rep[i], rep[j]): tuple(sorted((root[i], root[j]))) for i in range(n) for j in range(n) if rep[i] < rep[j] and root[i] != root[j] and far[i, j] <= media.FAR_BITS}
    got = media._cell_pairs(rows, None).to_pylist()
    assert sorted((r["a"], r["b"]) for r in got) == sorted(want)
    some = [want[r["a"], r["b"]] for r in media._cell_pairs(rows, 2).to_pylist()]
    assert all(some.count(k) == min(2, list(want.values()).count(k)) for k in set(want.values()))


def large_picture(rng, side):
    waves = np.cos(np.pi * (np.arange(side)[:, None] + 0.5) * np.arange(1, 41)[None] * 1.35 / side)
    image = waves @ (rng.standard_normal((40, 40)) / (1 + 0.03 * np.add.outer(np.arange(1, 41), np.arange(1, 41)))) @ waves.T
    return np.clip(128 + 52 * (image - image.mean()) / image.std(), 0, 255)


def warped(image, turn, scale, share=1.0):
    """Turned by degrees, resized, and cut to ``share`` of each side, by bilinear reading."""
    n = int(len(image) * scale * share)
    t, (y, x) = np.deg2rad(turn), np.mgrid[:n, :n] - (n - 1) / 2
    mid = (len(image) - 1) / 2
    sx = np.clip((x * np.cos(t) + y * np.sin(t)) / scale + mid, 0, len(image) - 1.001)
    sy = np.clip((y * np.cos(t) - x * np.sin(t)) / scale + mid, 0, len(image) - 1.001)
    i, j = sy.astype(int), sx.astype(int)
    fy, fx = sy - i, sx - j
    return image[i, j] * (1 - fx) * (1 - fy) + image[i, j + 1] * fx * (1 - fy) + image[i + 1, j] * (1 - fx) * fy + image[i + 1, j + 1] * fx * fy


def test_crops_turns_and_sizes_of_large_pictures_are_found(spark):
    rng = np.random.default_rng(17)
    rows, copies = [], []
    for k in range(6):
        image = large_picture(rng, 240)
        edits = [image[60:160, 90:200], image[20:220, 10:190] * 0.6 + 30, warped(image, 25, 1.0, 0.7), np.rot90(image), warped(image, 0, 0.8), media.resize(image, 2.0), warped(image, 10, 1.4, 0.8)]
        rows.append((100 * k, bytearray(media.to_pgm(image))))
        for n, part in enumerate(edits):
            rows.append((100 * k + n + 1, bytearray(media.to_pgm(part + rng.normal(0, 2, part.shape)))))
            copies.append((100 * k, 100 * k + n + 1))
    own = {r.image_id: r.class_id for r in media.group(spark.createDataFrame(rows, "image_id long, image binary").repartition(8)).collect()}
    assert np.mean([own[i] == own[j] for i, j in copies]) >= 0.9
    assert all(own[100 * k] == 100 * k for k in range(6))


def test_pictures_from_vectors(spark):
    rows = [(0, [0.1] * 64), (1, None), (None, [1.0]), (5, []), (2, [float("nan")] * 64)]
    got = media.pictures(spark.createDataFrame(rows, "vec_id long, embedding array<double>")).collect()
    assert sorted(str(r.image_id) for r in got) == sorted(["0", "1", "2", "None", "10", "11", "4"])
