import hashlib
import re
from datetime import date, timedelta

import pytest
import regex
from pyspark.sql import functions as F

from viewgap.llm import pii

KEY = "k"


def run(spark, texts, key=KEY):
    rows = spark.createDataFrame([(i, t, "x") for i, t in enumerate(texts)], "doc_id long, text string, pii string")
    return [(r.text, r.pii) for r in pii.pseudonymise(rows, key).orderBy("doc_id").collect()]


def luhn(s):
    d = [int(c) for c in s if c.isdigit()][::-1]
    return sum(x if k % 2 == 0 else (2 * x - 9 if x > 4 else 2 * x) for k, x in enumerate(d)) % 10 == 0


FOUND = {
    "card": ["4111111111111111", "4111 1111 1111 1111", "4111-1111-1111-1111", "378282246310005"],
    "phone": ["+1 (017) 555-7713", "+49 (30) 123-4567", "+49 30 1234567", "555-123-4567", "(555) 123-4567", "+1-555-123-4567", "+33 1 23 45 67 89", "+441632960961"],
    "ip": ["233.254.104.120", "1.2.3.4"],
    "email": ["und.34@mail7.example.com", "É.a@x.org"],
    "iso_date": ["2024-02-29", "1999-12-31"],
    "day_date": ["29.02.2024", "31/12/1999", "12/31/1999", "01-02-2003"],
    "ssn": ["123-45-6789", "899-99-9999"],
    "iban": ["DE89370400440532013000", "GB82 WEST 1234 5698 7654 32"],
    "secret": ["f3ef4d6b2755a36d7d9c25bd72c4d5f67e061fda", "ABCDEF0123456789ABCDEF0123456789"],
}
LEFT = ["4111111111111112", "2023-02-29", "31.04.2020", "29/02/2023", "666-45-6789", "000-45-6789", "DE89370400440532013001", "256.1.1.1", "1.2.3.4.5", "CC BY-NC 4.0", "version 3.", "12345", "a@b", "07-11"]


def test_each_format_is_kept(spark):
    texts = [f"see {v}, and {v}!" for vs in FOUND.values() for v in vs]
    kinds = [k for k, vs in FOUND.items() for _ in vs]
    values = [v for vs in FOUND.values() for v in vs]
    for (text, found), kind, value in zip(run(spark, texts), kinds, values, strict=True):
        assert [f.kind for f in found] == [kind, kind], (value, text)
        new = found[0].value
        assert text == f"see {new}, and {new}!" and value not in text
        if kind not in ("ip",):
            assert re.sub(r"[a-zé]", "a", re.sub(r"[A-ZÉ]", "A", re.sub(r"\d", "9", new))) == re.sub(r"[a-zé]", "a", re.sub(r"[A-ZÉ]", "A", re.sub(r"\d", "9", value))) or kind in ("secret",)
        full = pii.KINDS[kind]
        assert re.fullmatch(full.replace(r"\p{L}", "A-Za-zÀ-ÿ").replace("*+", "*"), new), new
        if kind == "card":
            assert luhn(new)


def test_invalid_values_and_plain_text_stay(spark):
    texts = [f"see {v} here" for v in LEFT] + ["", "no digits", None]
    for (text, found), was in zip(run(spark, texts), texts, strict=True):
        assert text == was and (found == [] if was is not None else found is None)


def luhn_digit(body):
    d = [int(c) for c in body][::-1]
    return str(-sum((2 * x - 9 if x > 4 else 2 * x) if k % 2 == 0 else x for k, x in enumerate(d)) % 10)


def plain_stream(kind, step, other):
    return hashlib.sha512(f"{KEY}|{kind}|{step}|{other}".encode()).hexdigest()


def plain_text(text, kind, hexa=False):
    """The Feistel network over characters, written anew."""
    half = len(text) // 2
    sides = [text[:half], text[half:]]
    upper = bool(re.search("[A-F]", text))
    for step in range(1, pii.ROUNDS + 1):
        at = 1 - step % 2
        stream, out = plain_stream(kind, step, sides[1 - at]), ""
        for i, c in enumerate(sides[at]):
            by = int(stream[2 * (i % 64) : 2 * (i % 64) + 2], 16)
            if hexa:
                x = "0123456789abcdef"[("0123456789abcdef".index(c.lower()) + by) % 16]
                out += x.upper() if upper else x
            elif re.match("[0-9a-zA-Z]", c):
                low, n = ("0", 10) if c.isdigit() else ("a", 26) if c.islower() else ("A", 26)
                out += chr((ord(c) - ord(low) + by) % n + ord(low))
            else:
                out += c
        sides[at] = out
    return "".join(sides)


def plain_pair(left, right, sizes, kind):
    sides = [left, right]
    for step in range(1, pii.ROUNDS + 1):
        at = 1 - step % 2
        sides[at] = (sides[at] + int(plain_stream(kind, step, sides[1 - at])[:15], 16) % sizes[at]) % sizes[at]
    return sides


def plain_date(day):
    n = (day - date(1900, 1, 1)).days
    a, b = plain_pair(n // 4297, n % 4297, (17, 4297), "date")
    return date(1900, 1, 1) + timedelta(a * 4297 + b)


def refill(shape, digits):
    left = iter(digits)
    return "".join(next(left) if c.isdigit() else c for c in shape)


def plain_value(m):
    """The pseudonym of one match, or itself."""
    kind = next(k for k, p in pii.KINDS.items() if regex.fullmatch(p, m))
    digits = re.sub("[^0-9]", "", m)
    if kind == "email":
        name, host = m.split("@")
        return plain_text(name, kind) + "@" + host
    if kind == "secret":
        return plain_text(m, kind, True)
    if kind == "iban":
        flat = m.replace(" ", "")
        number = lambda x: int("".join(str(int(c, 36)) for c in x))
        if number(flat[4:] + flat[:4]) % 97 != 1:
            return regex.sub(pii.WITHIN, lambda x: plain_value(x[0]), m)
        body = plain_text(flat[4:], kind)
        new = flat[:2] + f"{98 - number(body + flat[:2] + '00') % 97:02d}" + body
        return " ".join(new[k : k + 4] for k in range(0, len(new), 4)) if " " in m else new
    if kind == "phone":
        head = re.match(r"\+[0-9]{1,3}(?=[ .(-])|\+|", m)[0]
        return head + refill(m[len(head) :], plain_text(re.sub("[^0-9]", "", m[len(head) :]), kind)) if 8 <= len(digits) <= 15 else m
    if kind == "ip":
        p = [int(x) for x in m.split(".")]
        a, b = plain_pair(p[0] * 256 + p[1], p[2] * 256 + p[3], (65536, 65536), kind)
        return f"{a // 256}.{a % 256}.{b // 256}.{b % 256}"
    if kind in ("iso_date", "day_date"):
        p = [int(x) for x in re.split("[./-]", m)]
        swapped = kind == "day_date" and p[1] > 12
        y, mo, d = p if kind == "iso_date" else (p[2], p[0], p[1]) if swapped else (p[2], p[1], p[0])
        seps = re.sub("[0-9]", "", m)
        try:
            new = plain_date(date(y, mo, d)) if seps[0] == seps[1] else None
        except ValueError:
            new = None
        if new is None:
            return m
        if kind == "iso_date":
            return new.isoformat()
        form = "{}" if len(m) < 10 else "{:02d}"
        one, two = (new.month, new.day) if swapped else (new.day, new.month)
        return form.format(one) + seps[0] + form.format(two) + seps[1] + str(new.year)
    if kind == "ssn":
        area, group, serial = int(m[:3]), int(m[4:6]), int(m[7:])
        if not (1 <= area <= 899 and area != 666 and group and serial):
            return m
        a, b = plain_pair(area - 1 - (area > 666), (group - 1) * 9999 + serial - 1, (898, 99 * 9999), kind)
        return f"{a + 1 + (a >= 665):03d}-{b // 9999 + 1:02d}-{b % 9999 + 1:04d}"
    if not luhn(m):
        return m
    body = plain_text(digits[:-1], "card")
    return refill(m, body + luhn_digit(body))


def plain(text):
    return regex.sub(pii.ANY, lambda x: plain_value(x[0]), text)


def test_every_document_like_a_plain_feistel(spark):
    docs = spark.read.parquet("/root/testdata/sf0.001/documents.parquet").select("doc_id", "text")
    extra = [(-1 - k, f"x {v} y") for k, v in enumerate([v for vs in FOUND.values() for v in vs] + LEFT + MIXED)]
    rows = docs.unionByName(spark.createDataFrame(extra, "doc_id long, text string"))
    got = pii.pseudonymise(rows, KEY).withColumn("was", F.lit(None)).select("doc_id", "text").collect()
    was = {r.doc_id: r.text for r in rows.collect()}
    changed = 0
    for r in got:
        assert r.text == (None if was[r.doc_id] is None else plain(was[r.doc_id])), r.doc_id
        changed += r.text != was[r.doc_id]
    assert changed > len(extra) - len(LEFT) - 1


#: Valid values next to what looks like a part of them, or inside of what is not valid.
MIXED = [
    "ES91 2100 0418 4502 0005 1332 USA", "ES9121000418450200051332 I", "ID42 4111 1111 1111 1111", "DE42 4111 1111 1111 1111 11",
    "call 1.2.2003 or 3/25/2003",
]


def test_values_beside_others_are_found(spark):
    for (text, found), was in zip(run(spark, MIXED), MIXED, strict=True):
        assert found and text != was and "4111 1111 1111 1111" not in text and "2100 0418" not in text and "91210004184" not in text


def test_names_that_clash_long_texts_and_no_rows(spark):
    rows = spark.createDataFrame([(1, "see 4111111111111111", 5, 6, "w")], "`a.b` long, text string, p_found int, P_MADE int, pii string")
    got = pii.pseudonymise(rows, KEY)
    r = got.first()
    assert got.columns == rows.columns and r["p_found"] == 5 and r["P_MADE"] == 6 and "4111111111111111" not in r.text
    long = "a" * 2_000_000 + " " + "1" * 2_000_000 + " " + "x@" * 500_000 + " 4111111111111111"
    (text, found), = run(spark, [long])
    assert [f.found for f in found] == ["4111111111111111"] and len(text) == len(long)
    assert pii.pseudonymise(rows.limit(0), KEY).count() == 0


def test_equal_values_stay_linked_and_keys_matter(spark):
    a = run(spark, ["x 4111111111111111", "4111111111111111 y"])
    assert a[0][1][0].value == a[1][1][0].value
    assert run(spark, ["x 4111111111111111"], "other")[0][1][0].value != a[0][1][0].value


def test_the_permutation_is_one_to_one(spark):
    from pyspark.sql import functions as F

    dates = spark.range(73049).select(F.date_format(F.date_add(F.lit("1900-01-01").cast("date"), F.col("id").cast("int")), "yyyy-MM-dd").alias("d"))
    moved = dates.select(pii._iso_date(F.col("d"), KEY).alias("m"))
    assert moved.distinct().count() == 73049 and moved.where("m < '1900-01-01' or m > '2099-12-31'").count() == 0
    codes = spark.range(5000).select(F.lpad(F.col("id").cast("string"), 4, "0").alias("c"))
    assert codes.select(pii.permute_text(F.col("c"), KEY, "t").alias("m")).distinct().count() == 5000


def test_neighbours_and_borders(spark):
    text = "4111111111111111 5500005555555559\n1.2.3.4"
    (new, found), = run(spark, [text])
    assert [f.found for f in found] == ["4111111111111111", "5500005555555559", "1.2.3.4"]
    assert new.split() == [f.value for f in found] and run(spark, []) == []


def test_plan_has_no_python(spark):
    rows = spark.createDataFrame([(1, "a")], "doc_id long, text string")
    plan = pii.pseudonymise(rows, KEY)._jdf.queryExecution().executedPlan().toString()
    assert "Python" not in plan and "Arrow" not in plan and "Exchange" not in plan


@pytest.mark.parametrize("n", [1, 2, 3, 31])
def test_short_texts_permute_within_class(spark, n):
    from pyspark.sql import functions as F

    text = ("a7-Z" * 10)[:n]
    new = spark.range(1).select(pii.permute_text(F.lit(text), KEY, "t").alias("m")).first().m
    assert len(new) == n and [(c.isdigit(), c.isupper(), c == "-") for c in new] == [(c.isdigit(), c.isupper(), c == "-") for c in text]
