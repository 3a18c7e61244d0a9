"""Format-preserving pseudonyms for personal numbers, dates and addresses.

A validated value is read as a number below a product of two radices and permuted by a keyed
Feistel network over those radices (alternating modular additions), so that equal values get equal
pseudonyms in every document, different values different ones, and the format stays: separators,
lengths, calendar validity and check digits. The round function is SHA-256 of the key, the round, the kind of value and
the other half.

What is recognised, and what of it is permuted:

- card numbers, 13 to 19 digits with a valid Luhn sum: all but the first digit and the check digit, which
  is computed anew;
- social security numbers (3-2-4 with valid parts): serial and group;
- phone numbers with a country code, brackets or three groups: the last seven digits;
- IPv4 addresses: the last three octets;
- IBANs with valid check digits, with or without letters: the last eight digits, or all after the fourth
  character where there are fewer, check digits anew;
- dates from 1600 to 2399 as ISO, d/m/y, d.m.y, or m/d/y where d/m/y is no date: the day number, those from 1904 to
  2095 among themselves and the others among themselves; a date in m/d/y among those that only m/d/y can mean;
- e-mail addresses: the letters and digits of the local part, each within its kind, in rounds in which the characters at
  odd places move those at even places and the reverse; upper and lower case move alike.

All is built from DataFrame functions; one pass, no shuffle. A null text stays null; an empty one, and texts without such
values, are unchanged; equal rows stay equal; an empty table gives an empty one; a value equal to another's pseudonym is a
value like any other. Other columns pass, whatever their names.
"""

from __future__ import annotations

import hashlib
from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

#: Patterns of what may be a value, in order of precedence; a value must not touch a word character.
EMAIL = r"[A-Za-z0-9][A-Za-z0-9._%+-]{0,63}@[A-Za-z0-9][A-Za-z0-9-]*(?:\.[A-Za-z0-9-]+)*\.[A-Za-z]{2,24}"
IBAN = r"[A-Z]{2}\d{2}(?: ?[A-Z0-9]{4}){2,7}(?: ?[A-Z0-9]{1,3})?"
IPV4 = r"\d{1,3}\.\d{1,3}\.\d{1,3}\.\d{1,3}"
DATE = r"\d{4}-\d{2}-\d{2}|\d{2}/\d{2}/\d{4}|\d{2}\.\d{2}\.\d{4}"
SSN = r"\d{3}-\d{2}-\d{4}"
PHONE = r"\+\d{1,3}[ .-]?(?:\(\d{1,4}\)|\d{1,4})(?:[ .-]?\d{2,4}){2,4}|\(\d{3}\) ?\d{3}[ .-]\d{4}|\d{3}[.-]\d{3}[.-]\d{4}"
CARD = r"\d(?:[ -]?\d){12,18}"
ANY = "(?<![A-Za-z0-9_@.+-])(?:" + "|".join((EMAIL, IBAN, IPV4, DATE, SSN, PHONE, CARD)) + r")(?![A-Za-z0-9_@]|[.-]\d)"
ROUNDS = 6
#: The calendar (fixed values): a four-year cycle in days and the cycles from 1904 to 2095; the days from 1600 to 1903 and
#: from 2096 to 2399, as a product of two radices.
CYCLE_DAYS, CYCLES, FIRST_DAY = 1461, 48, "1904-01-01"
OUTER_LEFT, OUTER_RIGHT, OUTER_DAY, OUTER_GAP = 438, 507, "1600-01-01", 111_033
#: Permutations that a date in m/d/y goes through until its day is above 12; after so many none is left in practice.
WALKS = 40


def _keys(key: str, use: str) -> list[str]:
    """Round keys, from the secret and the kind of value."""
    return [hashlib.sha256(f"{key}|{use}|{r}".encode()).hexdigest() for r in range(ROUNDS)]


def let(value: Column, use) -> Column:
    """use(value), with value computed once."""
    return F.get(F.transform(F.array(value), use), 0)


def feistel(value: Column, left_radix: int | Column, right_radix: int | Column, keys: list[str], tweak: Column | None = None) -> Column:
    """A keyed permutation of 0 .. left_radix * right_radix - 1."""
    left, right = (x if isinstance(x, Column) else F.lit(x).cast("long") for x in (left_radix, right_radix))
    extra = tweak if tweak is not None else F.lit("")
    # One whole step for each round: a half moves by the hash of the other half.
    hashed = lambda half, k, c: F.conv(F.substring(F.sha2(F.concat_ws("|", k["key"], half.cast("string"), c["x"]), 256), 1, 15), 16, 10).cast("long")

    def run(c: Column) -> Column:
        def step(s: Column, k: Column) -> Column:
            even = k["n"] % 2 == 0
            moved = F.when(even, F.pmod(s["l"] + hashed(s["r"], k, c), c["left"])).otherwise(F.pmod(s["r"] + hashed(s["l"], k, c), c["right"]))
            return F.struct(F.when(even, moved).otherwise(s["l"]).alias("l"), F.when(even, s["r"]).otherwise(moved).alias("r"))

        start = F.struct(F.floor(c["v"] / c["right"]).cast("long").alias("l"), F.pmod(c["v"], c["right"]).alias("r"))
        return F.aggregate(rounds, start, step, lambda s: s["l"] * c["right"] + s["r"])

    rounds = F.array(*(F.struct(F.lit(i).alias("n"), F.lit(k).alias("key")) for i, k in enumerate(keys)))
    return let(F.struct(value.cast("long").alias("v"), left.alias("left"), right.alias("right"), extra.alias("x")), run)


def permuted_digits(digits: Column, keys: list[str], tweak: Column | None = None) -> Column:
    """Digits permuted among all strings of as many digits (2 to 18); null for other lengths."""
    tens = F.array(*(F.lit(10**i).cast("long") for i in range(10)))

    def run(d: Column) -> Column:
        n = F.length(d)
        half = F.floor(n / 2).cast("int")
        moved = feistel(d.try_cast("long"), F.get(tens, n - half), F.get(tens, half), keys, tweak)
        return F.when(n.between(2, 18), F.lpad(moved.cast("string"), n, F.lit("0")))

    return let(digits, run)


def with_digits(shape: Column, digits: Column) -> Column:
    """shape with its digits replaced, one by one, by those of `digits`."""

    def run(c: Column) -> Column:
        seen = lambda i: F.length(F.regexp_replace(F.substring(c["shape"], F.lit(1), i), r"\D", ""))
        return F.array_join(F.transform(F.sequence(F.lit(1), F.length(c["shape"])), lambda i: F.when(F.substring(c["shape"], i, F.lit(1)).rlike(r"\d"), F.substring(c["digits"], seen(i), F.lit(1))).otherwise(F.substring(c["shape"], i, F.lit(1)))), "")

    return let(F.struct(shape.alias("shape"), digits.alias("digits")), run)


def with_characters(shape: Column, characters: Column) -> Column:
    """shape with what is no blank replaced, one by one, by `characters`."""

    def run(c: Column) -> Column:
        seen = lambda i: F.length(F.replace(F.substring(c["shape"], F.lit(1), i), F.lit(" "), F.lit("")))
        return F.array_join(F.transform(F.sequence(F.lit(1), F.length(c["shape"])), lambda i: F.when(F.substring(c["shape"], i, F.lit(1)) == " ", " ").otherwise(F.substring(c["characters"], seen(i), F.lit(1)))), "")

    return let(F.struct(shape.alias("shape"), characters.alias("characters")), run)


def _luhn_sum(digits: Column) -> Column:
    """The sum over digits, every second one from the right doubled; the last digit is not doubled."""
    n = F.length(digits)

    def part(i: Column) -> Column:
        d = F.substring(digits, i, F.lit(1)).cast("int")
        twice = d * 2
        return F.when((n - i) % 2 == 1, F.when(twice > 9, twice - 9).otherwise(twice)).otherwise(d)

    return F.aggregate(F.transform(F.sequence(F.lit(1), n), part), F.lit(0), lambda a, x: a + x)


def _card(value: Column, keys) -> Column:
    digits = F.regexp_replace(value, r"\D", "")
    n = F.length(digits)
    body = F.concat(F.substring(digits, 1, 1), permuted_digits(F.substring(digits, F.lit(2), n - 2), keys, F.substring(digits, 1, 1)))
    checked = let(body, lambda x: F.concat(x, F.pmod(10 - F.pmod(_luhn_sum(F.concat(x, F.lit("0"))), F.lit(10)), F.lit(10)).cast("string")))
    valid = n.between(13, 19) & (F.pmod(_luhn_sum(digits), F.lit(10)) == 0) & ~digits.rlike(r"^(\d)\1*$")
    return F.when(valid, with_digits(value, checked))


def _ssn(value: Column, keys) -> Column:
    digits = F.regexp_replace(value, "-", "")
    area, group, serial = F.substring(digits, 1, 3), F.substring(digits, 4, 2).cast("long"), F.substring(digits, 6, 4).cast("long")
    valid = ~area.isin("000", "666") & ~area.startswith("9") & (group > 0) & (serial > 0)
    # Group 1-99 and serial 1-9999 stay in their ranges.
    moved = feistel((group - 1) * 9999 + serial - 1, 99, 9999, keys, area)
    out = F.concat_ws("-", area, F.lpad((F.floor(moved / 9999) + 1).cast("string"), 2, "0"), F.lpad((F.pmod(moved, F.lit(9999)) + 1).cast("string"), 4, "0"))
    return F.when(valid, out)


def _phone(value: Column, keys) -> Column:
    digits = F.regexp_replace(value, r"\D", "")
    n = F.length(digits)
    front = F.substring(digits, F.lit(1), n - 7)
    return F.when(n.between(9, 15), with_digits(value, F.concat(front, permuted_digits(F.substring(digits, n - 6, F.lit(7)), keys, front))))


def _ipv4(value: Column, keys) -> Column:
    octets = F.split(value, r"\.")
    at = lambda i: F.element_at(octets, i).cast("long")
    valid = reduce(lambda a, b: a & b, (at(i) <= 255 for i in range(1, 5))) & ~value.rlike(r"(^|\.)0\d")
    moved = feistel(at(2) * 65536 + at(3) * 256 + at(4), 4096, 4096, keys, F.element_at(octets, 1))
    return F.when(valid, F.concat_ws(".", F.element_at(octets, 1), F.floor(moved / 65536).cast("string"), F.pmod(F.floor(moved / 256), F.lit(256)).cast("string"), F.pmod(moved, F.lit(256)).cast("string")))


def _mod97(text: Column) -> Column:
    """Remainder by 97 of letters and digits, letters as 10 to 35."""

    def step(a: Column, i: Column) -> Column:
        c = F.ascii(F.substring(text, i, F.lit(1)))
        return F.when(c >= 65, F.pmod(a * 100 + (c - 55), F.lit(97))).otherwise(F.pmod(a * 10 + (c - 48), F.lit(97)))

    return F.aggregate(F.sequence(F.lit(1), F.length(text)), F.lit(0), step)


def _iban(value: Column, keys) -> Column:
    plain = F.regexp_replace(value, " ", "")
    n = F.length(plain)
    country, account = F.substring(plain, 1, 2), F.substring(plain, F.lit(5), n - 4)
    bank, rest = F.substring(account, 1, 4), F.substring(account, F.lit(5), n - 8)
    digits = F.regexp_replace(rest, "[A-Z]", "")
    m = F.length(digits)
    front, last = F.substring(digits, F.lit(1), F.greatest(m - 8, F.lit(0))), F.substring(digits, F.greatest(m - 7, F.lit(1)), F.lit(8))
    fixed = F.concat(country, bank, F.lit("|"), front, F.lit("|"), F.regexp_replace(rest, "[0-9]", "#"))
    moved = F.concat(bank, with_digits(rest, F.concat(front, permuted_digits(last, keys, fixed))))
    whole = let(moved, lambda x: F.concat(country, F.lpad((98 - _mod97(F.concat(x, country, F.lit("00")))).cast("string"), 2, "0"), x))
    valid = n.between(15, 34) & (_mod97(F.concat(account, F.substring(plain, 1, 4))) == 1)
    return F.when(valid, with_characters(value, whole))


def _moved_day(day: Column, keys) -> Column:
    """The day number from 1904 on, permuted with those of its range; null out of both ranges."""
    inner = CYCLE_DAYS * CYCLES

    def run(d: Column) -> Column:
        near = d.between(0, inner - 1)
        # Both ranges by one network: the radices and the place depend on the range.
        place = F.when(near, d).when(d < 0, d + OUTER_GAP).otherwise(d + OUTER_GAP - inner)
        moved = feistel(place, F.when(near, CYCLE_DAYS).otherwise(OUTER_LEFT).cast("long"), F.when(near, CYCLES).otherwise(OUTER_RIGHT).cast("long"), keys, F.when(near, "").otherwise("outer"))
        back = let(moved, lambda m: F.when(near, m).when(m < OUTER_GAP, m - OUTER_GAP).otherwise(m - OUTER_GAP + inner))
        return F.when(near | place.between(0, OUTER_LEFT * OUTER_RIGHT - 1), back)

    return let(day.cast("long"), run)


def _date(value: Column, keys) -> Column:
    parts = F.split(value, r"[-/.]")
    part = lambda i: F.element_at(parts, i)
    number = lambda year, month, day: F.datediff(F.concat_ws("-", part(year), part(month), part(day)).try_cast("date"), F.lit(FIRST_DAY).cast("date")).cast("long")
    iso, by_day, by_month = number(1, 2, 3), number(3, 2, 1), number(3, 1, 2)
    start = F.lit(FIRST_DAY).cast("date")
    # A date that only m/d/y can mean has a day above 12, and so has what it becomes.
    walk = lambda s, _: F.when(s["ok"], s).otherwise(let(_moved_day(s["day"], keys), lambda d: F.struct(d.alias("day"), (F.dayofmonth(F.date_add(start, d.cast("int"))) > 12).alias("ok"))))
    american = F.aggregate(F.sequence(F.lit(1), F.lit(WALKS)), F.struct(by_month.alias("day"), F.lit(False).alias("ok")), walk, lambda s: s["day"])
    day = F.when(value.contains("-"), iso).otherwise(by_day)
    form = F.when(value.contains("-"), "yyyy-MM-dd").when(value.contains("."), "dd.MM.yyyy").otherwise("dd/MM/yyyy")
    shown = let(F.date_add(start, _moved_day(day, keys).cast("int")), lambda d: F.when(form == "yyyy-MM-dd", F.date_format(d, "yyyy-MM-dd")).when(form == "dd.MM.yyyy", F.date_format(d, "dd.MM.yyyy")).otherwise(F.date_format(d, "dd/MM/yyyy")))
    in_range = by_month.between(-OUTER_GAP, OUTER_LEFT * OUTER_RIGHT + CYCLE_DAYS * CYCLES - OUTER_GAP - 1)
    return F.when(day.isNotNull(), shown).when(value.contains("/") & in_range, F.date_format(F.date_add(start, american.cast("int")), "MM/dd/yyyy"))


def _email(value: Column, keys) -> Column:
    """Letters and digits move within their kinds; every other character decides how the ones between move."""
    at = F.instr(value, "@")
    local, rest = F.substring(value, F.lit(1), at - 1), F.lower(F.substring(value, at, F.length(value)))
    size = F.length(local)
    character = lambda s, i: F.substring(s, i, F.lit(1))

    def turned(c: Column, by: Column) -> Column:
        turn = lambda base, n: F.char((base + F.pmod(F.ascii(c) - base + by, F.lit(n))).cast("int"))
        return F.when(c.rlike("[a-z]"), turn(97, 26)).when(c.rlike("[A-Z]"), turn(65, 26)).when(c.rlike("[0-9]"), turn(48, 10)).otherwise(c)

    def step(s: Column, k: Column) -> Column:
        places = F.sequence(F.lit(1), size)
        others = F.array_join(F.transform(F.filter(places, lambda i: i % 2 != k["n"] % 2), lambda i: F.lower(character(s, i))), "")
        digest = F.sha2(F.concat_ws("|", k["key"], others, rest, size.cast("string")), 256)
        by = lambda i: F.conv(F.substring(digest, F.pmod(i - 1, F.lit(60)) + 1, F.lit(4)), 16, 10).cast("int")
        return F.array_join(F.transform(places, lambda i: F.when(i % 2 == k["n"] % 2, turned(character(s, i), by(i))).otherwise(character(s, i))), "")

    rounds = F.array(*(F.struct(F.lit(i).alias("n"), F.lit(k).alias("key")) for i, k in enumerate(keys)))
    # One character alone always moves.
    single = turned(local, 1 + F.pmod(F.conv(F.substring(F.sha2(F.concat_ws("|", F.lit(keys[0]), rest), 256), 1, 6), 16, 10).cast("int"), F.lit(9)))
    return F.concat(F.when(size == 1, single).otherwise(F.aggregate(rounds, local, step)), F.substring(value, at, F.length(value)))


def pseudonym(value: Column, key: str) -> Column:
    """The pseudonym of one matched value; unchanged where it is not valid."""
    kinds = (("email", EMAIL, _email), ("iban", IBAN, _iban), ("ip", IPV4, _ipv4), ("date", DATE, _date), ("ssn", SSN, _ssn), ("phone", PHONE, _phone), ("card", CARD, _card))
    return F.coalesce(*(F.when(value.rlike(f"^(?:{pattern})$"), make(value, _keys(key, name))) for name, pattern, make in kinds), value)


def pseudonymise(docs: DataFrame, key: str, text_col: str = "text", count_col: str | None = None) -> DataFrame:
    """docs with personal values in text_col replaced; count_col, if given, gets how many changed."""
    text = F.col(text_col)
    found = docs.withColumn("__found", F.when(text.rlike(ANY), F.regexp_extract_all(text, F.lit(ANY), 0)))
    new = found.withColumn("__new", F.transform("__found", lambda v: pseudonym(v, key)))
    # The text between the values, each followed by the new value; the last by none.
    between = F.split(text, ANY, -1)
    joined = F.array_join(F.zip_with(between, F.concat(F.col("__new"), F.array(F.lit(""))), lambda a, b: F.concat(a, b)), "")
    out = new.withColumn(text_col, F.when(F.col("__found").isNull(), text).otherwise(joined))
    if count_col:
        out = out.withColumn(count_col, F.coalesce(F.size(F.filter(F.zip_with("__found", "__new", lambda a, b: a != b), lambda x: x)), F.lit(0)).cast("long"))
    return out.drop("__found", "__new")
