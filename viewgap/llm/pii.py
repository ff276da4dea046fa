"""PII pseudonyms that keep their format, from DataFrame functions alone.

Numbers, dates, addresses and secrets are found by one pattern, validated by
their own rules, and replaced by a keyed permutation within their format: a
Feistel network over their digits (or over their number within all valid
values). It is one to one, so equal values get equal pseudonyms in every
document and different values stay different. Values that fail validation
and all other text stay as they are. Everything is a narrow projection.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from viewgap.llm.common import quoted, spare

ROUNDS = 8

# The formats that are looked for, in the order they are tried.
EMAIL = r"(?<![\p{L}0-9._+-])[\p{L}0-9][\p{L}0-9._+-]*+@(?:[A-Za-z0-9-]+\.)+[A-Za-z]{2,}"
SECRET = r"(?<![A-Za-z0-9])(?:[0-9a-f]{32,64}|[0-9A-F]{32,64})(?![A-Za-z0-9])"
#: Lengths of account codes by country.
IBAN_LENGTHS = {
    15: "NO", 16: "BE", 18: "DK FI FO GL NL", 19: "MK SI", 20: "AT BA EE KZ LT LU XK", 21: "CH HR LI LV",
    22: "BG BH CR DE GB GE IE ME RS VA", 23: "AE GI IL IQ TL", 24: "AD CZ ES MD PK RO SA SE SK TN VG", 25: "LY PT ST", 26: "IS TR",
    27: "BI DJ FR GR IT MC MR SM", 28: "AL AZ BY CY DO GT HU LB PL SV", 29: "BR EG PS QA UA", 30: "JO KW MU", 31: "MT SC", 32: "LC", 33: "RU",
}


def _iban_forms() -> str:
    forms = []
    for n, countries in IBAN_LENGTHS.items():
        rest = (n - 4) % 4
        tail = f"(?: ?[A-Z0-9]{{{rest}}})" if rest else ""
        forms.append(f"(?:{countries.replace(' ', '|')})[0-9]{{2}}(?: ?[A-Z0-9]{{4}}){{{(n - 4) // 4}}}{tail}")
    return rf"(?<![A-Za-z0-9])(?:{'|'.join(forms)})(?![A-Za-z0-9])"


IBAN = _iban_forms()
PHONE = (
    r"(?<![0-9A-Za-z+])\+[0-9]{1,3}(?:[ .-]?\([0-9]{1,4}\))?(?:[ .-]?[0-9]{1,5}){2,6}(?![0-9])"
    r"|(?<![0-9A-Za-z.-])(?:\([0-9]{3}\) ?|[0-9]{3}[.-])[0-9]{3}[.-][0-9]{4}(?![0-9.-]?[0-9])"
)
IP = r"(?<![0-9.])(?:(?:25[0-5]|2[0-4][0-9]|1[0-9]{2}|[1-9]?[0-9])\.){3}(?:25[0-5]|2[0-4][0-9]|1[0-9]{2}|[1-9]?[0-9])(?!\.?[0-9])"
ISO_DATE = r"(?<![0-9-])(?:19|20)[0-9]{2}-(?:0[1-9]|1[0-2])-(?:0[1-9]|[12][0-9]|3[01])(?![0-9-])"
DAY_DATE = (
    r"(?<![0-9./-])(?:(?:0?[1-9]|[12][0-9]|3[01])[./-](?:0?[1-9]|1[0-2])"
    r"|(?:0?[1-9]|1[0-2])/(?:1[3-9]|2[0-9]|3[01]))[./-](?:19|20)[0-9]{2}(?![0-9])"
)
SSN = r"(?<![0-9-])[0-9]{3}-[0-9]{2}-[0-9]{4}(?![0-9-])"
CARD = (
    r"(?<![0-9])(?:[0-9]{13,19}|[0-9]{4}(?: [0-9]{4}){2} [0-9]{1,4}|[0-9]{4}(?:-[0-9]{4}){2}-[0-9]{1,4}"
    r"|[0-9]{4}[ -][0-9]{6}[ -][0-9]{5})(?![0-9])"
)
KINDS = {
    "email": EMAIL, "secret": SECRET, "iban": IBAN, "phone": PHONE, "ip": IP,
    "iso_date": ISO_DATE, "day_date": DAY_DATE, "ssn": SSN, "card": CARD,
}
ANY = "|".join(f"(?:{p})" for p in KINDS.values())
#: Kinds that are looked for again within an account code that fails validation.
WITHIN = "|".join(f"(?:{KINDS[k]})" for k in ("phone", "ssn", "card"))
MAYBE = r"[0-9][0-9.)/-]|[0-9] [0-9(]|@|[0-9a-fA-F]{32}"
#: Days from 1900-01-01 to 2099-12-31 are 17 * 4297.
DATE_SIDES = (17, 4297)
FIRST_DAY = "1900-01-01"


def _stream(key: str, kind: str, step: Column, other: Column) -> Column:
    """128 hex digits that depend on the key and the other half."""
    return F.sha2(F.concat_ws("|", F.lit(key), F.lit(kind), step.cast("string"), other), 512)


def _number(key: str, kind: str, step: Column, other: Column, size: int) -> Column:
    """A number below ``size`` that depends on the key and the other half."""
    digits = F.substring(_stream(key, kind, step, other.cast("string")), 1, 15)
    return F.pmod(F.conv(digits, 16, 10).cast("long"), F.lit(size).cast("long"))


def permute_pair(left: Column, right: Column, sizes: tuple[int, int], key: str, kind: str) -> Column:
    """A keyed permutation of pairs (left < sizes[0], right < sizes[1]), as a struct l, r."""

    def step(state: Column, n: Column) -> Column:
        odd = n % 2 == 1
        new_l = F.pmod(state["l"] + _number(key, kind, n, state["r"], sizes[0]), F.lit(sizes[0]).cast("long"))
        new_r = F.pmod(state["r"] + _number(key, kind, n, state["l"], sizes[1]), F.lit(sizes[1]).cast("long"))
        return F.struct(F.when(odd, new_l).otherwise(state["l"]).alias("l"), F.when(odd, state["r"]).otherwise(new_r).alias("r"))

    start = F.struct(left.cast("long").alias("l"), right.cast("long").alias("r"))
    return F.aggregate(F.sequence(F.lit(1), F.lit(ROUNDS)), start, step)


def _shifted(half: Column, stream: Column, capitals: Column | None) -> Column:
    """Each character moved within its class by a byte of the stream; others stay."""
    digits = F.filter(F.split(half, ""), lambda c: c != "")

    def move(c: Column, i: Column) -> Column:
        by = F.conv(F.substring(stream, F.pmod(i, F.lit(64)) * 2 + 1, F.lit(2)), 16, 10).cast("int")
        if capitals is not None:
            at = F.instr(F.lit("0123456789abcdef"), F.lower(c)) - 1
            out = F.substring(F.lit("0123456789abcdef"), F.pmod(at + by, F.lit(16)) + 1, F.lit(1))
            return F.when(capitals, F.upper(out)).otherwise(out)
        turn = lambda first, n: F.char(F.pmod(F.ascii(c) - first + by, F.lit(n)) + first)
        return (
            F.when(c.between("0", "9"), turn(48, 10)).when(c.between("a", "z"), turn(97, 26)).when(c.between("A", "Z"), turn(65, 26)).otherwise(c)
        )

    return F.array_join(F.transform(digits, move), "")


def permute_text(text: Column, key: str, kind: str, hexadecimal: bool = False) -> Column:
    """A keyed permutation of strings that keeps every character's class and place.

    Hexadecimal strings keep the case of their letters as a whole.
    """
    capitals = text.rlike("[A-F]") if hexadecimal else None
    cut = (F.length(text) / 2).cast("int")

    def step(state: Column, n: Column) -> Column:
        odd = n % 2 == 1
        new_l = _shifted(state["l"], _stream(key, kind, n, state["r"]), capitals)
        new_r = _shifted(state["r"], _stream(key, kind, n, state["l"]), capitals)
        return F.struct(F.when(odd, new_l).otherwise(state["l"]).alias("l"), F.when(odd, state["r"]).otherwise(new_r).alias("r"))

    start = F.struct(F.substring(text, F.lit(1), cut).alias("l"), F.substring(text, cut + 1, F.length(text)).alias("r"))
    done = F.aggregate(F.sequence(F.lit(1), F.lit(ROUNDS)), start, step)
    return F.concat(done["l"], done["r"])


def _only(text: Column, kept: str) -> Column:
    return F.regexp_replace(text, f"[^{kept}]", "")


def _luhn_sum(digits: Column, doubled: int) -> Column:
    """The Luhn sum; places from the right with parity ``doubled`` count twice."""
    places = F.transform(
        F.filter(F.split(F.reverse(digits), ""), lambda c: c != ""),
        lambda c, i: F.when(i % 2 == doubled, F.element_at(F.array(*[F.lit(x) for x in (0, 2, 4, 6, 8, 1, 3, 5, 7, 9)]), c.cast("int") + 1)).otherwise(c.cast("int")),
    )
    return F.aggregate(places, F.lit(0), lambda a, x: a + x)


def _refill(shape: Column, digits: Column) -> Column:
    """``shape`` with its digits replaced in order by ``digits``."""
    chars = F.filter(F.split(shape, ""), lambda c: c != "")
    start = F.struct(F.lit("").alias("done"), digits.alias("left"))

    def step(s: Column, c: Column) -> Column:
        digit = c.between("0", "9")
        return F.struct(
            F.concat(s["done"], F.when(digit, F.substring(s["left"], 1, 1)).otherwise(c)).alias("done"),
            F.when(digit, F.substring(s["left"], F.lit(2), F.length(s["left"]))).otherwise(s["left"]).alias("left"),
        )

    return F.aggregate(chars, start, step)["done"]


def _card(m: Column, key: str) -> Column:
    """Luhn-valid numbers stay Luhn-valid; the check digit is made anew."""
    digits = _only(m, "0-9")
    body = permute_text(F.substring(digits, F.lit(1), F.length(digits) - 1), key, "card")
    check = F.pmod(-_luhn_sum(body, 0), F.lit(10)).cast("string")
    return F.when(_luhn_sum(digits, 1) % 10 == 0, _refill(m, F.concat(body, check))).otherwise(m)


def _phone(m: Column, key: str) -> Column:
    """Numbers of 8 to 15 digits; a country code that is set apart stays."""
    head = F.regexp_extract(m, r"^\+[0-9]{1,3}(?=[ .(-])|^\+", 0)
    rest = F.substring(m, F.length(head) + 1, F.length(m))
    count = F.length(_only(m, "0-9"))
    return F.when(count.between(8, 15), F.concat(head, _refill(rest, permute_text(_only(rest, "0-9"), key, "phone")))).otherwise(m)


def _ip(m: Column, key: str) -> Column:
    part = F.transform(F.split(m, r"\."), lambda x: x.cast("long"))
    pair = permute_pair(part[0] * 256 + part[1], part[2] * 256 + part[3], (65536, 65536), key, "ip")
    byte = lambda side, high: (F.floor(side / 256) if high else F.pmod(side, F.lit(256))).cast("long").cast("string")
    return F.concat_ws(".", byte(pair["l"], True), byte(pair["l"], False), byte(pair["r"], True), byte(pair["r"], False))


def _valid_day(y: Column, mo: Column, d: Column) -> Column:
    leap = ((y % 4 == 0) & (y % 100 != 0)) | (y % 400 == 0)
    most = F.when(mo == 2, F.when(leap, 29).otherwise(28)).when(mo.isin(4, 6, 9, 11), 30).otherwise(31)
    return d <= most


def _moved_date(y: Column, mo: Column, d: Column, key: str) -> Column:
    date = F.try_to_timestamp(F.concat_ws("-", y, F.lpad(mo, 2, "0"), F.lpad(d, 2, "0")), F.lit("yyyy-MM-dd")).cast("date")
    n = F.datediff(date, F.lit(FIRST_DAY).cast("date")).cast("long")
    right = DATE_SIDES[1]
    pair = permute_pair(F.floor(n / right), F.pmod(n, F.lit(right).cast("long")), DATE_SIDES, key, "date")
    return F.date_add(F.lit(FIRST_DAY).cast("date"), (pair["l"] * right + pair["r"]).cast("int"))


def _iso_date(m: Column, key: str) -> Column:
    p = [F.substring(m, *at) for at in ((1, 4), (6, 2), (9, 2))]
    ok = _valid_day(*[x.cast("int") for x in p])
    return F.when(ok, F.date_format(_moved_date(*p, key), "yyyy-MM-dd")).otherwise(m)


def _day_date(m: Column, key: str) -> Column:
    """Day, month, year; month, day, year where the second number can only be a day."""
    part = F.split(m, "[./-]")
    apart = F.regexp_replace(m, "[0-9]", "")
    swapped = part[1].cast("int") > 12
    d, mo, y = F.when(swapped, part[1]).otherwise(part[0]), F.when(swapped, part[0]).otherwise(part[1]), part[2]
    ok = _valid_day(y.cast("int"), mo.cast("int"), d.cast("int")) & (F.substring(apart, 1, 1) == F.substring(apart, 2, 1))
    date = _moved_date(y, mo, d, key)
    # a pseudonym whose day could be read as a month is written with the day first all the same
    bare = F.length(m) < 10
    parts = [F.when(bare, n.cast("string")).otherwise(F.lpad(n.cast("string"), 2, "0")) for n in (F.dayofmonth(date), F.month(date))]
    first, second = F.when(swapped, parts[1]).otherwise(parts[0]), F.when(swapped, parts[0]).otherwise(parts[1])
    moved = F.concat(first, F.substring(apart, 1, 1), second, F.substring(apart, 2, 1), F.year(date).cast("string"))
    return F.when(ok, moved).otherwise(m)


def _ssn(m: Column, key: str) -> Column:
    """Areas 001 to 899 without 666, groups 01 to 99, serials 0001 to 9999."""
    area, group, serial = (F.substring(m, *at).cast("long") for at in ((1, 3), (5, 2), (8, 4)))
    ok = area.between(1, 899) & (area != 666) & (group > 0) & (serial > 0)
    pair = permute_pair(area - 1 - (area > 666).cast("long"), (group - 1) * 9999 + serial - 1, (898, 99 * 9999), key, "ssn")
    new_area = pair["l"] + 1 + (pair["l"] >= 665).cast("long")
    pad = lambda x, n: F.lpad(x.cast("long").cast("string"), n, "0")
    moved = F.concat_ws("-", pad(new_area, 3), pad(F.floor(pair["r"] / 9999) + 1, 2), pad(F.pmod(pair["r"], F.lit(9999)) + 1, 4))
    return F.when(ok, moved).otherwise(m)


def _mod97(code: Column) -> Column:
    chars = F.filter(F.split(code, ""), lambda c: c != "")
    return F.aggregate(
        chars,
        F.lit(0),
        lambda a, c: F.when(c.between("0", "9"), (a * 10 + F.ascii(c) - 48) % 97).otherwise((a * 100 + F.ascii(c) - 55) % 97).cast("int"),
    )


def _iban(m: Column, key: str) -> Column:
    """Valid account codes keep country and length; the check digits are made anew."""
    flat = F.regexp_replace(m, " ", "")
    country, body = F.substring(flat, 1, 2), F.substring(flat, F.lit(5), F.length(flat))
    ok = _mod97(F.concat(body, country, F.substring(flat, 3, 2))) == 1
    moved = permute_text(body, key, "iban")
    check = F.lpad((98 - _mod97(F.concat(moved, country, F.lit("00")))).cast("string"), 2, "0")
    # all but letters for letters: put the characters back between the spaces
    done = F.concat(country, check, moved)
    spaced = F.when(F.instr(m, " ") > 0, F.trim(F.regexp_replace(done, "(.{4})", "$1 "))).otherwise(done)
    return F.when(ok, spaced).otherwise(m)


def _email(m: Column, key: str) -> Column:
    at = F.instr(m, "@")
    return F.concat(permute_text(F.substring(m, F.lit(1), at - 1), key, "email"), F.substring(m, at, F.length(m)))


MADE = {
    "email": _email, "secret": lambda m, key: permute_text(m, key, "secret", hexadecimal=True), "iban": _iban, "phone": _phone, "ip": _ip,
    "iso_date": _iso_date, "day_date": _day_date, "ssn": _ssn, "card": _card,
}


def _rebuilt(text: Column, pattern: str, values: Column) -> Column:
    """``text`` with its matches of ``pattern`` replaced in order by ``values``."""
    return F.array_join(F.zip_with(F.split(text, pattern, -1), F.array_append(values, F.lit("")), lambda a, b: F.concat(a, b)), "")


def _value(m: Column, key: str, kinds: tuple[str, ...]) -> Column:
    value = m
    for name in reversed(kinds):
        value = F.when(m.rlike(f"^(?:{KINDS[name]})$"), MADE[name](m, key)).otherwise(value)
    return value


def pseudonym(m: Column, key: str) -> Column:
    """struct(kind, value): the pseudonym of one found value.

    Within an account code that fails validation, the kinds of ``WITHIN`` are
    looked for; their kind is "part".
    """
    kind = F.lit(None).cast("string")
    for name in reversed(KINDS):
        kind = F.when(m.rlike(f"^(?:{KINDS[name]})$"), F.lit(name)).otherwise(kind)
    value = _value(m, key, tuple(KINDS))
    parts = F.transform(F.regexp_extract_all(m, F.lit(WITHIN), F.lit(0)), lambda x: _value(x, key, ("phone", "ssn", "card")))
    failed = (kind == "iban") & (value == m)
    return F.struct(
        F.when(failed, "part").otherwise(kind).alias("kind"), F.when(failed, _rebuilt(m, WITHIN, parts)).otherwise(value).alias("value")
    )


def pseudonymise(docs: DataFrame, key: str, column: str = "text") -> DataFrame:
    """``docs`` with ``column`` rewritten, and pii: array of struct(kind, found, value) of what was replaced.

    Null texts stay null and have a null array; texts without findings have an
    empty one and are unchanged. Repeated rows are rewritten alike. Other
    columns pass through, whatever their names; a column named ``pii`` is
    replaced. ``found`` holds the raw value: drop it before the result leaves.
    """
    text = F.col(quoted(column))
    found, made = spare(docs, "p_found", "p_made")
    matches = F.when(text.rlike(MAYBE), F.regexp_extract_all(text, F.lit(ANY), F.lit(0))).otherwise(
        F.when(text.isNotNull(), F.array().cast("array<string>"))
    )
    out = docs.withColumn(found, matches)
    out = out.withColumn(made, F.transform(found, lambda m: F.struct(m.alias("found"), pseudonym(m, key).alias("made"))))
    values = F.transform(made, lambda x: x["made"]["value"])
    replaced = F.filter(made, lambda x: x["made"]["value"] != x["found"])
    return (
        out.withColumn("pii", F.transform(replaced, lambda x: F.struct(x["made"]["kind"].alias("kind"), x["found"].alias("found"), x["made"]["value"].alias("value"))))
        .withColumn(column, F.when(F.size(found) > 0, _rebuilt(text, ANY, values)).otherwise(text))
        .drop(found, made)
    )
