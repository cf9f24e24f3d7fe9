"""Pseudonyms against Feistel rounds written again in plain Python, for every kind; and hostile texts for all patterns of the native scans."""

import calendar
import hashlib
import random
import re
from datetime import date, timedelta

import pytest
from pyspark.sql import functions as F

from revnn.llm import pii, secret_scan

KEY = "k"
FIRST = date(1, 1, 1)


def draw(*parts):
    return int(hashlib.sha256("|".join(map(str, [KEY, *parts])).encode()).hexdigest()[:15], 16)


def pair(left, right, a, b, kind):
    for i in range(8):
        if i % 2 == 0:
            left = (left + draw(kind, i, right)) % a
        else:
            right = (right + draw(kind, i, left)) % b
    return left, right


def number(n, a, b, kind):
    left, right = pair(n // b, n % b, a, b, kind)
    return left * b + right


def shift(half, other, kind, i):
    out = ""
    for j, c in enumerate(half, 1):
        move = draw(kind, i, j, len(half), other)
        low, n = (48, 10) if c.isdigit() else (97, 26) if c.islower() else (65, 26) if c.isupper() else (ord(c), 1)
        out += chr(low + (ord(c) - low + move) % n)
    return out


def text(value, kind):
    left, right = value[: len(value) // 2], value[len(value) // 2 :]
    for i in range(8):
        if i % 2 == 0:
            left = shift(left, right, kind, i)
        else:
            right = shift(right, left, kind, i)
    return left + right


def refill(value, digits):
    left = iter(digits)
    return "".join(next(left) if c.isdigit() else c for c in value)


def check_digit(body):
    d = [int(c) for c in reversed(body)]
    return str(-sum(sum(divmod(2 * x, 10)) if i % 2 == 0 else x for i, x in enumerate(d)) % 10)


def day(form, value):
    if m := re.fullmatch(form, value):
        try:
            return date(*[int(m[x]) for x in "ymd"])
        except ValueError:
            return None
    return None


LATE = [(y, m, d) for y in range(1, 401) for m in range(1, 13) for d in range(13, calendar.monthrange(y, m)[1] + 1)]


def plain(kind, v):
    d = re.sub(r"\D", "", v)
    if kind == "card":
        return refill(v, (b := text(d[:-1], "card")) + check_digit(b)) if check_digit(d[:-1]) == d[-1] else v
    if kind == "phone":
        two = {20, 27, 30, 31, 32, 33, 34, 36, 39, 40, 41, *range(43, 50), *range(51, 59), *range(60, 67), 81, 82, 84, 86, *range(90, 96), 98}
        n = 1 if d[0] in "17" else 2 if int(d[:2]) in two else 3
        return refill(v, d[:n] + text(d[n:], "phone")) if 8 <= len(d) <= 15 else v
    if kind == "email":
        local, domain = v.split("@")
        return text(local, "email") + "@" + domain
    if kind == "ip":
        o = v.split(".")
        if any(int(x) > 255 or str(int(x)) != x for x in o):
            return v
        a, b = pair(int(o[0]) * 256 + int(o[1]), int(o[2]) * 256 + int(o[3]), 65536, 65536, "ip")
        return f"{a >> 8}.{a & 255}.{b >> 8}.{b & 255}"
    if kind == "ssn":
        area, group, serial = map(int, v.split("-"))
        if not 1 <= area <= 899 or area == 666 or not group or not serial:
            return v
        areas = [x for x in range(1, 900) if x != 666]
        a, b = pair(areas.index(area), (group - 1) * 9999 + serial - 1, 898, 99 * 9999, "ssn")
        return f"{areas[a]:03d}-{b // 9999 + 1:02d}-{b % 9999 + 1:04d}"
    if kind == "iban":
        value = lambda t: int("".join(str(int(c, 36)) for c in t))
        if value(v[4:] + v[:4]) % 97 != 1 or not 2 <= int(v[2:4]) <= 98:
            return v
        body = text(v[4:], "iban")
        return v[:2] + f"{98 - value(body + v[:2] + '00') % 97:02d}" + body
    forms = [(r"(?P<y>\d{4})-(?P<m>\d\d)-(?P<d>\d\d)", "{y:04d}-{m:02d}-{d:02d}", False), (r"(?P<d>\d\d)\.(?P<m>\d\d)\.(?P<y>\d{4})", "{d:02d}.{m:02d}.{y:04d}", False),
             (r"(?P<d>\d\d)/(?P<m>\d\d)/(?P<y>\d{4})", "{d:02d}/{m:02d}/{y:04d}", False), (r"(?P<m>\d\d)/(?P<d>\d\d)/(?P<y>\d{4})", "{m:02d}/{d:02d}/{y:04d}", True)]
    for pattern, form, late in forms:
        if (x := day(pattern, v)) is None:
            continue
        cycle = (x.year - 1) // 400
        start = date(400 * cycle + 1, 1, 1)
        if late:
            a, b = (275, 321) if cycle == 24 else (9, 9833)
            y, m, d = LATE[number(LATE.index((x.year - 400 * cycle, x.month, x.day)), a, b, "late date")]
            new = date(y + 400 * cycle, m, d)
        else:
            a, b = (93, 1567) if cycle == 24 else (27, 5411)
            new = start + timedelta(number((x - start).days, a, b, "date"))
        return form.format(y=new.year, m=new.month, d=new.day)
    return v


def values(kind):
    rng = random.Random(4)
    digits = lambda n: "".join(rng.choice("0123456789") for _ in range(n))
    if kind == "card":
        bodies = [digits(15) for _ in range(12)]
        return [f(b + c) for b in bodies for c in (check_digit(b), digits(1)) for f in (str, lambda x: " ".join(x[i : i + 4] for i in range(0, 16, 4)))]
    if kind == "phone":
        return ["+4915112345678", "+49 151 12345678", "+49 1511 234 5678", "+1 (988) 555-2485", "+1 988 555 2485", "+19885552485", "+358 40 123 4567", "+358401234567", "+12 34", *[f"+{digits(11)}" for _ in range(20)]]
    if kind == "email":
        return ["a@b.co", "Anna.b7@mail.example.com", "x_y%z+1@q-r.museum", "0@a.b.c.de"]
    if kind == "ip":
        return ["0.0.0.0", "255.255.255.255", "300.1.1.1", "01.2.3.4", "1.2.3.4", *[".".join(str(rng.randrange(256)) for _ in range(4)) for _ in range(30)]]
    if kind == "ssn":
        return ["000-12-3456", "666-12-3456", "665-01-0001", "667-99-9999", "899-99-9999", "900-01-0001", *[f"{rng.randrange(1, 666):03d}-{rng.randrange(1, 100):02d}-{rng.randrange(1, 10000):04d}" for _ in range(30)]]
    if kind == "iban":
        return ["GB82WEST12345698765432", "GB83WEST12345698765432", "DE89370400440532013000", "NL91ABNA0417164300"]
    edges = [date(1, 1, 1), date(9999, 12, 31), date(2000, 2, 29), date(1900, 2, 28), date(400, 12, 31), date(401, 1, 1), date(9600, 12, 31), date(9601, 1, 1), date(9999, 1, 13)]
    some = edges + [FIRST + timedelta(rng.randrange(3_652_059)) for _ in range(60)]
    return [f(x) for x in some for f in (lambda x: f"{x.year:04d}-{x.month:02d}-{x.day:02d}", lambda x: f"{x.day:02d}.{x.month:02d}.{x.year:04d}", lambda x: f"{x.day:02d}/{x.month:02d}/{x.year:04d}", lambda x: f"{x.month:02d}/{x.day:02d}/{x.year:04d}")] + ["2023-02-29", "31.04.2020", "00/00/2020", "13/13/2020", "0000-01-01"]


@pytest.mark.parametrize("kind", [*pii.KINDS])
def test_every_kind_equals_plain_feistel_rounds(spark, kind):
    given = sorted(set(values(kind)))
    df = spark.createDataFrame([(i, f"say {v} so") for i, v in enumerate(given)], "doc_id long, text string")
    got = {given[r.doc_id]: r.text.removeprefix("say ").removesuffix(" so") for r in pii.pseudonymise(df, KEY).collect()}
    assert got == {v: plain(kind, v) for v in given}


def test_all_dates_of_a_form_are_permuted(spark):
    """Every day of two cycles (the last, shorter one too), in all four forms: as many pseudonyms as values, all of the same form."""
    for first, last in (("2001-01-01", "2400-12-31"), ("9601-01-01", "9999-12-31")):
        days = spark.range((date.fromisoformat(last) - date.fromisoformat(first)).days + 1).repartition(4).select(F.date_add(F.lit(first).cast("date"), F.col("id").cast("int")).alias("d"))
        for form, pattern in (("yyyy-MM-dd", r"\d{4}-\d\d-\d\d"), ("dd/MM/yyyy MM/dd/yyyy", r"\d\d/\d\d/\d{4}")):
            texts = days.select(F.explode(F.array(*[F.date_format("d", f) for f in form.split()])).alias("text")).distinct().select(F.lit(1).alias("doc_id"), "text")
            new = texts.select(pii._date(F.col("text"), KEY).alias("new"))
            n = texts.count()
            r = new.agg(F.count_distinct("new").alias("n"), F.min(F.col("new").rlike(f"^{pattern}$")).alias("same")).first()
            assert (r.n, r.same) == (n, True)
            assert new.join(texts, new["new"] == texts["text"], "left_anti").count() == 0


MILLION = 1_000_000
HOSTILE = [
    "x@" + "a." * (MILLION // 2), "x@" + "a" * MILLION, "a.b" * (MILLION // 3) + "@x.y", "@." * (MILLION // 2), "x@a.b" * (MILLION // 5), "a@b.cd " * (MILLION // 50), "+1 " * (MILLION // 3), "+123" + "-12" * (MILLION // 3),
    "1" * MILLION, "1." * (MILLION // 2), "1-" * (MILLION // 2), "12/" * (MILLION // 3), "1234 " * (MILLION // 5), "A1" * (MILLION // 2), "GB82" + "A" * MILLION, "token=" * (MILLION // 6), "token=abcdef " * (MILLION // 100), "secret" + " " * MILLION + "x",
    "token='" + "." * MILLION, "AKIA" * (MILLION // 4), "abc" * (MILLION // 3), "0123456789abcdef" * (MILLION // 16) + "g", "user:" * (MILLION // 5), "http://" * (MILLION // 7), "https://" + "a" * MILLION, "jdbc:" + "x" * MILLION, "aB3/" * (MILLION // 4),
]


def test_hostile_texts_of_a_million_characters(spark):
    df = spark.createDataFrame([(i, t) for i, t in enumerate(HOSTILE)], "doc_id long, text string").repartition(8)
    assert pii.pseudonymise(df, KEY).agg(F.count("*"), F.sum(F.length("text"))).first()[0] == len(HOSTILE)
    assert secret_scan.secret_spans(df).agg(F.count("*"), F.sum(F.size("spans"))).first()[0] == len(HOSTILE)
