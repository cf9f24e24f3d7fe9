"""Format-preserving pseudonyms by DataFrame functions only: validated numbers, dates and addresses are permuted under a key inside their format."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from revnn.llm.common import table

ROUNDS = 8
#: Only for the registered query and tests; a user passes a key of their own.
DEMO_KEY = "key for tests"

# Patterns of the kinds, tried in this order at each place. Groups repeat a bounded number of times: the engine recurses once for each repeat of a group.
KINDS = {
    "email": r"[A-Za-z0-9][A-Za-z0-9._%+-]{0,63}@(?:[A-Za-z0-9-]{1,63}\.){1,8}[A-Za-z]{2,63}",
    "phone": r"(?<![\w+])\+\d{1,3}[ .-]?(?:\(\d{2,4}\)|\d{2,4})(?:[ .-]?\d{2,4}){2,3}(?!\d)",
    "iban": r"(?<![A-Za-z0-9])[A-Z]{2}\d{2}[A-Z0-9]{11,30}(?![A-Za-z0-9])",
    "ip": r"(?<![\d.])\d{1,3}(?:\.\d{1,3}){3}(?!\.?\d)",
    "date": r"(?<![\d-])\d{4}-\d{2}-\d{2}(?![\d-])|(?<![\d./])(?:\d{2}\.\d{2}\.\d{4}|\d{2}/\d{2}/\d{4})(?![\d./])",
    "ssn": r"(?<![\d-])\d{3}-\d{2}-\d{4}(?![\d-])",
    "card": r"(?<!\d)(?:\d{4} \d{4} \d{4} \d{1,7}|\d{4}-\d{4}-\d{4}-\d{1,7}|\d{4}[ -]\d{6}[ -]\d{5}|\d{13,19})(?!\d)",
}
ANY = "|".join(f"(?:{p})" for p in KINDS.values())
#: The calendar repeats after 400 years. Years 1 to 9999 are 24 such cycles and one of 399 years.
CYCLE, LAST_CYCLE = 146_097, 24
#: (a, b) with a x b values: all days of a cycle and of the last one; then their days after the 12th, a cycle having 4,800 months.
DAYS, LAST_DAYS = (27, 5_411), (93, 1_567)
LATE_DAYS, LAST_LATE_DAYS = (9, 9_833), (275, 321)
MONTHS = 4_800
#: Calling codes of one and of two digits; all others have three.
CALLING_CODE = r"^(?:[17]|2[07]|3[0-469]|4[013-9]|5[1-8]|6[0-6]|8[1246]|9[0-58]|\d{3})"


def _draw(key: str, *parts: Column) -> Column:
    """A keyed number below 2^60."""
    return F.conv(F.substring(F.sha2(F.concat_ws("|", F.lit(key), *[p.cast("string") for p in parts]), 256), 1, 15), 16, 10).cast("long")


def permute_pair(left: Column, right: Column, sizes: tuple[int, int], key: str, kind: str) -> Column:
    """Struct (l, r): alternating Feistel rounds on Z_a x Z_b, a bijection for any key."""
    a, b = sizes

    def go(s: Column, i: Column) -> Column:
        even = i % 2 == 0
        drawn = _draw(key, F.lit(kind), i, F.when(even, s["r"]).otherwise(s["l"]))
        return F.struct(F.when(even, (s["l"] + drawn) % a).otherwise(s["l"]).alias("l"), F.when(even, s["r"]).otherwise((s["r"] + drawn) % b).alias("r"))

    return F.aggregate(F.sequence(F.lit(0), F.lit(ROUNDS - 1)), F.struct(left.cast("long").alias("l"), right.cast("long").alias("r")), go)


def _shifted(half: Column, other: Column, key: str, kind: str, i: Column) -> Column:
    """Each digit or ASCII letter of `half` moves within its class by a draw from the other half and its place."""

    def one(j: Column) -> Column:
        c = F.substr(half, j, F.lit(1))
        code, move = F.ascii(c), _draw(key, F.lit(kind), i, j, F.length(half), other)
        turn = lambda low, n: F.char(low + (code - low + move) % n)
        return F.when(c.rlike("^[0-9]$"), turn(48, 10)).when(c.rlike("^[a-z]$"), turn(97, 26)).when(c.rlike("^[A-Z]$"), turn(65, 26)).otherwise(c)

    return F.when(F.length(half) == 0, F.lit("")).otherwise(F.array_join(F.transform(F.sequence(F.lit(1), F.greatest(F.length(half), F.lit(1))), one), ""))


def permute_text(value: Column, key: str, kind: str) -> Column:
    """Feistel rounds on the halves of a text: same length, same character classes, a bijection among texts of one shape."""
    cut = F.floor(F.length(value) / 2).cast("int")

    def go(s: Column, i: Column) -> Column:
        even = i % 2 == 0
        return F.struct(F.when(even, _shifted(s["l"], s["r"], key, kind, i)).otherwise(s["l"]).alias("l"), F.when(even, s["r"]).otherwise(_shifted(s["r"], s["l"], key, kind, i)).alias("r"))

    start = F.struct(F.substr(value, F.lit(1), cut).alias("l"), F.substr(value, cut + 1, F.length(value)).alias("r"))
    return F.aggregate(F.sequence(F.lit(0), F.lit(ROUNDS - 1)), start, go, lambda s: F.concat(s["l"], s["r"]))


def _digits(value: Column) -> Column:
    return F.regexp_replace(value, "[^0-9]", "")


def _refill(value: Column, digits: Column) -> Column:
    """The format of `value` with its digits replaced in order."""
    at = lambda j: F.length(_digits(F.substr(value, F.lit(1), j)))
    one = lambda j: F.when(F.substr(value, j, F.lit(1)).rlike("^[0-9]$"), F.substr(digits, at(j), F.lit(1))).otherwise(F.substr(value, j, F.lit(1)))
    return F.array_join(F.transform(F.sequence(F.lit(1), F.length(value)), one), "")


def _luhn_sum(digits: Column, doubled: int) -> Column:
    """Sum of digits from the right; every second one, from place `doubled` on, counts as the digit sum of its double."""
    d = lambda j: F.substr(F.reverse(digits), j, F.lit(1)).cast("int")
    two = lambda x: F.when(x > 4, 2 * x - 9).otherwise(2 * x)
    return F.aggregate(F.sequence(F.lit(1), F.length(digits)), F.lit(0), lambda s, j: s + F.when(j % 2 == doubled % 2, two(d(j))).otherwise(d(j)))


def _card(m: Column, key: str) -> Column:
    d = _digits(m)
    body = permute_text(F.substr(d, F.lit(1), F.length(d) - 1), key, "card")
    check = lambda b: F.concat(b, F.pmod(10 - _luhn_sum(b, 1) % 10, F.lit(10)).cast("string"))
    fresh = F.element_at(F.transform(F.array(body), check), 1)
    return F.when(_luhn_sum(d, 2) % 10 == 0, F.element_at(F.transform(F.array(fresh), lambda x: _refill(m, x)), 1))


def _phone(m: Column, key: str) -> Column:
    """The calling code stays, by a rule on the digits alone; so equal numbers in other formats get equal digits."""
    lead = F.regexp_extract(_digits(m), CALLING_CODE, 0)
    national = F.substr(_digits(m), F.length(lead) + 1, F.lit(20))
    fresh = F.concat(lead, permute_text(national, key, "phone"))
    return F.when(F.length(_digits(m)).between(8, 15), F.element_at(F.transform(F.array(fresh), lambda x: _refill(m, x)), 1))


def _ip(m: Column, key: str) -> Column:
    o = F.transform(F.split(m, r"\."), lambda x: x.cast("int"))
    good = F.forall(o, lambda x: x <= 255) & ~m.rlike(r"(?:^|\.)0\d")  # one spelling a number
    both = permute_pair(F.get(o, F.lit(0)) * 256 + F.get(o, F.lit(1)), F.get(o, F.lit(2)) * 256 + F.get(o, F.lit(3)), (65_536, 65_536), key, "ip")
    fresh = F.transform(F.array(both), lambda s: F.concat_ws(".", *[x.cast("string") for x in (F.shiftright(s["l"], 8), s["l"] % 256, F.shiftright(s["r"], 8), s["r"] % 256)]))
    return F.when(good, F.element_at(fresh, 1))


def _date(m: Column, key: str) -> Column:
    """A valid date moves inside its 400 years, in its own format.

    With slashes, what can be read day first is, and stays so; the rest (month first, a day after the 12th) moves among dates of that kind. So each form is permuted in itself."""
    first = F.make_date(F.lit(1), F.lit(1), F.lit(1))

    def moved(day: Column, late: bool, form: str) -> Column:
        """`day`: days since 0001-01-01; the place in the cycle is permuted, by its rank among late days if `late`."""

        def one(n: Column) -> Column:
            cycle = F.floor(n / CYCLE).cast("int")
            start, last = F.date_add(first, cycle * CYCLE), cycle == LAST_CYCLE
            months = lambda d: (F.year(d) - F.year(start)) * 12 + F.month(d) - 1
            rank = n - cycle * CYCLE - (12 * (months(F.date_add(first, n.cast("int"))) + 1) if late else 0)
            at = F.array(F.struct(rank.cast("long").alias("rank"), start.alias("start"), last.alias("last")))

            def turn(x: Column) -> Column:
                full, short = (LATE_DAYS, LAST_LATE_DAYS) if late else (DAYS, LAST_DAYS)
                by = lambda size: permute_pair(F.floor(x["rank"] / size[1]), x["rank"] % size[1], size, key, "late date" if late else "date")
                whole = lambda size: F.get(F.transform(F.array(by(size)), lambda s: s["l"] * size[1] + s["r"]), F.lit(0))
                return F.struct(F.when(x["last"], whole(short)).otherwise(whole(full)).cast("int").alias("rank"), x["start"].alias("start"))

            def back(x: Column) -> Column:
                if not late:
                    return F.date_add(x["start"], x["rank"])
                # the month that holds a rank is within two of the mean
                about = F.floor(x["rank"] * MONTHS / (CYCLE - 12 * MONTHS)).cast("int")
                early = lambda k: F.datediff(F.add_months(x["start"], k), x["start"]) - 12 * k
                month = F.array_max(F.filter(F.sequence(F.greatest(about - 2, F.lit(0)), about + 2), lambda k: early(k) <= x["rank"]))
                return F.get(F.transform(F.array(month), lambda k: F.date_add(F.add_months(x["start"], k), x["rank"] - early(k) + 12)), F.lit(0))

            return F.get(F.transform(F.transform(at, turn), lambda x: F.date_format(back(x), form)), F.lit(0))

        return F.get(F.transform(F.filter(F.array(day), lambda n: n >= 0), one), F.lit(0))

    def by(form: str, late: bool = False) -> Column:
        return moved(F.datediff(F.try_to_timestamp(m, F.lit(form)).cast("date"), first).cast("long"), late, form)

    return F.when(m.contains("-"), by("yyyy-MM-dd")).when(m.contains("."), by("dd.MM.yyyy")).otherwise(F.coalesce(by("dd/MM/yyyy"), by("MM/dd/yyyy", True)))


def _ssn(m: Column, key: str) -> Column:
    """Area 001-899 but 666, group 01-99, serial 0001-9999."""
    area, group, serial = (F.regexp_extract(m, r"(\d+)-(\d+)-(\d+)", i).cast("int") for i in (1, 2, 3))
    good = area.between(1, 899) & (area != 666) & (group > 0) & (serial > 0)
    new = permute_pair(F.when(area > 666, area - 2).otherwise(area - 1), (group - 1) * 9999 + serial - 1, (898, 99 * 9999), key, "ssn")
    say = lambda s: F.format_string("%03d-%02d-%04d", F.when(s["l"] >= 665, s["l"] + 2).otherwise(s["l"] + 1), F.floor(s["r"] / 9999) + 1, s["r"] % 9999 + 1)
    return F.when(good, F.get(F.transform(F.array(new), say), F.lit(0)))


def _mod97(text: Column) -> Column:
    def go(s: Column, j: Column) -> Column:
        c = F.substr(text, j, F.lit(1))
        return F.when(c.rlike("^[0-9]$"), (s * 10 + F.ascii(c) - 48) % 97).otherwise((s * 100 + F.ascii(c) - 55) % 97)

    return F.aggregate(F.sequence(F.lit(1), F.length(text)), F.lit(0), go)


def _iban(m: Column, key: str) -> Column:
    """The country stays, the account is permuted, the check digits are made anew."""
    land, body = F.substring(m, 1, 2), F.substr(m, F.lit(5), F.length(m))
    fresh = F.transform(F.array(permute_text(body, key, "iban")), lambda b: F.concat(land, F.lpad((98 - _mod97(F.concat(b, land, F.lit("00")))).cast("string"), 2, "0"), b))
    # check digits 00, 01 and 99 pass the sum too, but no bank writes them, and their bodies belong to 97, 98 and 02
    return F.when((_mod97(F.concat(body, F.substring(m, 1, 4))) == 1) & F.substring(m, 3, 2).between("02", "98"), F.get(fresh, F.lit(0)))


def _email(m: Column, key: str) -> Column:
    """The local part is permuted by character class; the domain stays."""
    at = F.instr(m, "@")
    return F.concat(permute_text(F.substr(m, F.lit(1), at - 1), key, "email"), F.substr(m, at, F.length(m)))


_MAKE = {"email": _email, "phone": _phone, "iban": _iban, "ip": _ip, "date": _date, "ssn": _ssn, "card": _card}


def pseudonymise(docs: DataFrame, key: str) -> DataFrame:
    """docs' doc_id, the rewritten text, and the number of values rewritten of each kind, row for row.

    Equal values of a kind get equal pseudonyms in every document and run with the same key; different values different ones (cards and phones: different
    digits; dates: by form). Values that fail their check (Luhn, mod 97, calendar, ranges) stay as they are. Null or empty text stays; texts may be very
    long: no pattern recurses with their length; rows with equal or null ids stay apart; no documents, no rows; other columns are left out."""
    text = F.coalesce(F.col("text"), F.lit(""))
    named = lambda m: [F.when(m.rlike(f"^(?:{p})$"), F.struct(F.lit(k).alias("kind"), _MAKE[k](m, key).alias("new"))) for k, p in KINDS.items()]
    changed = lambda m: F.coalesce(*named(m))
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").alias("text"), F.when(text.rlike(ANY), F.regexp_extract_all(text, F.lit(ANY), F.lit(0))).alias("hits"))
    rows = rows.withColumn("made", F.transform("hits", changed))
    fresh = F.zip_with(F.zip_with("hits", "made", lambda h, x: F.coalesce(x["new"], h)), F.split("text", ANY, -1), lambda h, gap: F.concat(gap, F.coalesce(h, F.lit(""))))
    count = lambda k: F.coalesce(F.size(F.filter("made", lambda x: (x["kind"] == k) & x["new"].isNotNull())), F.lit(0))
    return rows.select("doc_id", F.when(F.col("hits").isNull(), F.col("text")).otherwise(F.array_join(fresh, "")).alias("text"), *[F.when(F.col("hits").isNull(), F.lit(0)).otherwise(count(k)).cast("long").alias(f"n_{k}") for k in KINDS])


def op8(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pseudonymise(table(spark, sf_dir, "documents"), DEMO_KEY)
