"""Format-preserving pseudonyms for personal data, in SQL functions only.

A value is found by its format and validated: check digits of cards (Luhn) and account
numbers (mod 97), octets of addresses, number ranges of social-security and North
American telephone numbers, the calendar for dates. A valid value is replaced by another
valid value of the same format: a keyed Feistel network permutes the value's domain

    (a, b) -> ((a + PRF(b)) mod A, b), then (a, (b + PRF(a)) mod B), ...

over pairs of numbers below A and B with A * B the size of the domain, so it is one to
one and needs no table. PRF is SHA-256 under the key and the kind. Equal values get
equal pseudonyms in every document and spelling, and whoever has the key can restore
them with their spelling (``invert=True``). Separators, country codes, the leading digit of
a card and the top-level domain of an address stay; check digits are made anew.

A date moves among those whose day and month have as many digits when written short, and
whose day is as clearly no month, so that every spelling can be read back: 9.3.1999 never
becomes a date that hides whether it was padded, and 02/28/2021, which only the month-first
reading makes a date, stays month-first. Dates that both readings allow are day-first.

A text is cut at the matches of one pattern, each match is replaced, and the parts are
joined: no row leaves its task and no Python runs. Every repeat in the patterns is bounded,
so that neither the matcher's stack nor its time grows with a long run of characters; of a
mailbox name beyond 64 characters, which no address has, the end counts.

Defined results: a null text stays null and has no matches; values that fail their
validation stay as they are; rows are handled each for itself, in every number.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from sigrules.llm.batches import free_name, without_columns

ROUNDS = 8

#: The formats looked for, in the order in which they are tried at a place.
FORMATS = {
    "email": r"[A-Za-z0-9][A-Za-z0-9._%+-]{0,63}+@(?:[A-Za-z0-9-]{1,63}+\.){1,20}[A-Za-z]{2,24}",
    "iban": r"[A-Z]{2}[0-9]{2}(?: ?[0-9]{4}){2,7}(?: ?[0-9]{1,3})?(?![0-9A-Za-z])",
    "ssn": r"[0-9]{3}-[0-9]{2}-[0-9]{4}(?![0-9-])",
    "date": r"(?:(?:19|20)[0-9]{2}-[0-9]{2}-[0-9]{2}|[0-9]{1,2}[./][0-9]{1,2}[./](?:19|20)[0-9]{2})(?![0-9./-][0-9])(?![0-9])",
    "ip": r"[0-9]{1,3}\.[0-9]{1,3}\.[0-9]{1,3}\.[0-9]{1,3}(?![0-9])(?!\.[0-9])",
    "phone": r"(?:\+[0-9]{1,3}[ .-]?)?\([0-9]{2,4}\)[ .-]?[0-9]{3,4}[ .-]?[0-9]{3,4}(?![0-9])|\+[0-9](?:[ .-]?[0-9]){6,14}(?![0-9])|[0-9]{3}[ .-][0-9]{3}[ .-][0-9]{4}(?![0-9-])",
    "card": r"(?:[0-9]{13,19}|[0-9]{4}(?:-[0-9]{4}){2}-[0-9]{1,7}|[0-9]{4}(?: [0-9]{4}){3}|[0-9]{4}[ -][0-9]{6}[ -][0-9]{5})(?![0-9])",
}
KINDS = tuple(FORMATS)
#: nothing of a number or word may stand before a match
PATTERN = r"(?<![0-9A-Za-z_])(?<![0-9][.-])(?:" + "|".join(FORMATS.values()) + ")"
#: what every match holds: texts without it are passed through
SIGN = r"@|[0-9][0-9 ().-]{5,}[0-9]|[0-9][./-][0-9]"

#: The days of each month but for 29 February, and the years that dates have.
MONTH_DAYS = (31, 28, 31, 30, 31, 30, 31, 31, 30, 31, 30, 31)
FIRST_YEAR, YEARS = 1900, 200
#: first and last day and month of the cells within which dates move
_CELLS = [(d, m) for d in ((1, 9), (10, 12), (13, 31)) for m in ((1, 9), (10, 12))]


def _prf(key: str, kind: str, *parts: Column) -> Column:
    """A keyed 56-bit number of the parts."""
    text = F.concat_ws("|", F.lit(key), F.lit(kind), *(p.cast("string") for p in parts))
    return F.conv(F.substring(F.sha2(text, 256), 1, 14), 16, 10).cast("long")


def permute(a: Column, b: Column, size_a: Column, size_b: Column, key: str, kind: str, invert: bool = False) -> Column:
    """struct(a, b): the permuted pair of numbers below size_a and size_b."""
    sign = -1 if invert else 1

    def step(s: Column, i: Column) -> Column:
        even = (i % 2) == 0
        new_a = F.pmod(s["a"] + sign * (_prf(key, kind, i, s["b"]) % size_a), size_a)
        new_b = F.pmod(s["b"] + sign * (_prf(key, kind, i, s["a"]) % size_b), size_b)
        return F.struct(F.when(even, new_a).otherwise(s["a"]).alias("a"), F.when(even, s["b"]).otherwise(new_b).alias("b"))

    order = [F.lit(i) for i in (range(ROUNDS - 1, -1, -1) if invert else range(ROUNDS))]
    return F.aggregate(F.array(*order), F.struct(a.cast("long").alias("a"), b.cast("long").alias("b")), step)


def _digits(text: Column) -> Column:
    return F.regexp_replace(text, "[^0-9]", "")


def _int(text: Column, start: int | Column, length: int | Column) -> Column:
    start = F.lit(start) if isinstance(start, int) else start
    length = F.lit(length) if isinstance(length, int) else length
    return F.substring(text, start, length).try_cast("long")


def _pad(number: Column, width: int | Column) -> Column:
    width = F.lit(width) if isinstance(width, int) else width
    return F.lpad(number.cast("string"), width, F.lit("0"))


def _let(value: Column, then) -> Column:
    """then(value), with ``value`` computed once."""
    return F.element_at(F.transform(F.array(value), then), 1)


def permute_digits(digits: Column, key: str, kind: str, invert: bool = False) -> Column:
    """A string of up to 34 digits, permuted among those of its length."""
    half = F.floor(F.length(digits) / 2).cast("int")
    rest = F.length(digits) - half
    size = lambda n: F.pow(F.lit(10.0), n).cast("long")
    left = F.when(half > 0, _int(digits, 1, half)).otherwise(0)
    new = permute(left, _int(digits, half + 1, rest), size(half), size(rest), key, kind, invert)
    return _let(new, lambda p: F.concat(F.when(half > 0, _pad(p["a"], half)).otherwise(""), _pad(p["b"], rest)))


def _refill(original: Column, digits: Column) -> Column:
    """``original`` with its digits replaced in order by ``digits``."""
    chars = F.filter(F.split(original, ""), lambda c: c != "")
    start = F.struct(F.lit("").alias("out"), F.lit(0).alias("used"))

    def put(s: Column, c: Column) -> Column:
        is_digit = c.rlike("^[0-9]$")
        return F.struct(F.concat(s["out"], F.when(is_digit, F.substring(digits, s["used"] + 1, F.lit(1))).otherwise(c)).alias("out"), (s["used"] + is_digit.cast("int")).alias("used"))

    return F.aggregate(chars, start, put, lambda s: s["out"])


def _luhn_sum(digits: Column) -> Column:
    """The Luhn sum of digits whose last one is the check digit."""
    n = F.length(digits)
    at = F.sequence(F.lit(1), n)

    def one(i: Column) -> Column:
        d = F.substring(digits, i, F.lit(1)).cast("int")
        twice = d * 2
        return F.when((n - i) % 2 == 1, F.when(twice > 9, twice - 9).otherwise(twice)).otherwise(d)

    return F.aggregate(F.transform(at, one), F.lit(0), lambda s, x: s + x)


def _mod97(number: Column) -> Column:
    """The remainder by 97 of a long string of digits, three at a time."""
    parts = F.regexp_extract_all(number, F.lit("[0-9]{1,3}"), F.lit(0))
    return F.aggregate(parts, F.lit(0).cast("long"), lambda s, p: (s * F.pow(F.lit(10.0), F.length(p)).cast("long") + p.cast("long")) % 97)


def _country_digits(text: Column) -> Column:
    return F.concat(*((F.ascii(F.substring(text, i, 1)) - 55).cast("string") for i in (1, 2)))


def _iban_valid(m: Column) -> Column:
    d = _digits(m)
    return _mod97(F.concat(F.substring(d, F.lit(3), F.length(d)), _country_digits(m), F.substring(d, 1, 2))) == 1


def _iban(m: Column, key: str, invert: bool) -> Column:
    d = _digits(m)
    return _let(
        permute_digits(F.substring(d, F.lit(3), F.length(d)), key, "iban", invert),
        lambda body: _refill(m, F.concat(_pad(98 - _mod97(F.concat(body, _country_digits(m), F.lit("00"))), 2), body)),
    )


def _card_valid(m: Column) -> Column:
    d = _digits(m)
    return F.length(d).between(13, 19) & (_luhn_sum(d) % 10 == 0)


def _card(m: Column, key: str, invert: bool) -> Column:
    d = _digits(m)
    body = F.concat(F.substring(d, 1, 1), permute_digits(F.substring(d, F.lit(2), F.length(d) - 2), key, "card", invert))
    return _let(body, lambda b: _refill(m, F.concat(b, F.pmod(-_luhn_sum(F.concat(b, F.lit("0"))), F.lit(10)).cast("string"))))


def _ssn_valid(m: Column) -> Column:
    return ~m.rlike("^(000|666|9)|-00-|0000$")


def _ssn(m: Column, key: str, invert: bool) -> Column:
    area, group, serial = _int(m, 1, 3), _int(m, 5, 2), _int(m, 8, 4)
    index = (area - F.when(area > 666, 2).otherwise(1)) * 99 + group - 1
    new = permute(index, serial - 1, F.lit(898 * 99), F.lit(9999), key, "ssn", invert)

    def back(p: Column) -> Column:
        area = F.floor(p["a"] / 99) + 1
        return F.concat_ws("-", _pad(F.when(area >= 666, area + 1).otherwise(area), 3), _pad(p["a"] % 99 + 1, 2), _pad(p["b"] + 1, 4))

    return _let(new, back)


def _octets(m: Column) -> list[Column]:
    return [F.split_part(m, F.lit("."), F.lit(k)).try_cast("long") for k in range(1, 5)]


def _ip_valid(m: Column) -> Column:
    return reduce(lambda x, y: x & y, (o <= 255 for o in _octets(m)))


def _ip(m: Column, key: str, invert: bool) -> Column:
    o = _octets(m)
    new = permute(o[0] * 256 + o[1], o[2] * 256 + o[3], F.lit(65536), F.lit(65536), key, "ip", invert)
    return _let(new, lambda p: F.concat_ws(".", *(x.cast("long").cast("string") for k in "ab" for x in (F.floor(p[k] / 256), p[k] % 256))))


def _date_parts(m: Column) -> Column:
    """Numbers of year, month and day, and whether the month stands first."""
    part = lambda k: F.element_at(F.split(m, "[./-]"), k).try_cast("int")
    iso = m.rlike("^[0-9]{4}-")
    turned = ~iso & m.contains("/") & (part(1) <= 12) & (part(2) > 12)
    year, month = F.when(iso, part(1)).otherwise(part(3)), F.when(iso | ~turned, part(2)).otherwise(part(1))
    day = F.when(iso, part(3)).when(turned, part(2)).otherwise(part(1))
    return F.struct(year.alias("y"), month.alias("m"), day.alias("d"), turned.alias("turned"))


def _leap(y: Column) -> Column:
    return ((y % 4 == 0) & (y % 100 != 0)) | (y % 400 == 0)


def _last_day(y: Column, m: Column) -> Column:
    return F.element_at(F.array(*map(F.lit, MONTH_DAYS)), m) + F.when((m == 2) & _leap(y), 1).otherwise(0)


def _date_valid(m: Column) -> Column:
    known = lambda p: p["m"].between(1, 12) & (p["d"] >= 1) & (p["d"] <= _last_day(p["y"], F.greatest(F.lit(1), F.least(F.lit(12), p["m"]))))
    return _let(_date_parts(m), known) & ~(m.contains(".") & m.contains("/"))


def _cell(p: Column, first: tuple[int, int], months: tuple[int, int], key: str, invert: bool) -> Column:
    """struct(y, m, d) of a date of one cell, moved within it."""
    widths = [max(0, min(first[1], MONTH_DAYS[m - 1]) - first[0] + 1) for m in range(months[0], months[1] + 1)]
    before = [sum(widths[:k]) for k in range(len(widths))]
    at = F.element_at(F.array(*map(F.lit, before)), p["m"] - months[0] + 1) + p["d"] - first[0]
    new = permute(p["y"] - FIRST_YEAR, at, F.lit(YEARS), F.lit(sum(widths)), key, f"date{first[0]}-{months[0]}", invert)

    def back(q: Column) -> Column:
        k = F.size(F.filter(F.array(*map(F.lit, before)), lambda b: b <= q["b"]))
        day = q["b"] - F.element_at(F.array(*map(F.lit, before)), k) + first[0]
        return F.struct((q["a"] + FIRST_YEAR).cast("int").alias("y"), (k + months[0] - 1).cast("int").alias("m"), day.cast("int").alias("d"))

    return _let(new, back)


def _leap_day(p: Column, key: str, invert: bool) -> Column:
    """29 February, moved among the leap years: 1904 to 2096, for 1900 and 2100 have none."""
    new = permute(F.lit(0), F.floor((p["y"] - 1904) / 4), F.lit(1), F.lit(49), key, "leap day", invert)
    return _let(new, lambda q: F.struct((1904 + 4 * q["b"]).cast("int").alias("y"), F.lit(2).alias("m"), F.lit(29).alias("d")))


def _date(m: Column, key: str, invert: bool) -> Column:
    """Day, month and year keep their order, separators and numbers of digits."""

    def moved(p: Column) -> Column:
        out = F.when((p["m"] == 2) & (p["d"] == 29), _leap_day(p, key, invert))
        for days, months in _CELLS:
            out = out.when(p["d"].between(*days) & p["m"].between(*months), _cell(p, days, months, key, invert))
        return out

    def spelt(p: Column) -> Column:
        sep = F.regexp_extract(m, "[./-]", 0)
        size = lambda k: F.length(F.element_at(F.split(m, "[./-]"), k))
        iso = m.rlike("^[0-9]{4}-")
        turned = _date_parts(m)["turned"]

        def put(q: Column) -> Column:
            one, two = F.when(turned, q["m"]).otherwise(q["d"]), F.when(turned, q["d"]).otherwise(q["m"])
            short = F.concat_ws("", _wide(one, size(1)), sep, _wide(two, size(2)), sep, q["y"].cast("string"))
            return F.when(iso, F.concat_ws("-", q["y"].cast("string"), _pad(q["m"], 2), _pad(q["d"], 2))).otherwise(short)

        return _let(moved(p), put)

    return _let(_date_parts(m), spelt)


def _wide(number: Column, width: Column) -> Column:
    """At least ``width`` digits: a short spelling stays short, as numbers keep their size."""
    text = number.cast("string")
    return F.when(F.length(text) < width, F.lpad(text, width, F.lit("0"))).otherwise(text)


def _phone_valid(m: Column) -> Column:
    d = _digits(m)
    plain = m.rlike("^[0-9]{3}[ .-]")  # without a plus or parentheses only North American numbers count
    return F.length(d).between(8, 15) & (~plain | d.rlike("^[2-9][0-9]{2}[2-9][0-9]{6}$"))


def _phone(m: Column, key: str, invert: bool) -> Column:
    d = _digits(m)
    american = d.rlike("^1?[2-9][0-9]{2}[2-9][0-9]{6}$") & (F.length(d).isin(10, 11)) & (~m.startswith("+") | m.startswith("+1"))
    lead = F.when(american, F.length(d) - 10).otherwise(F.when(m.startswith("+"), 2).otherwise(0)).cast("int")
    tail = F.substring(d, lead + 1, F.length(d) - lead)
    area, exchange = _int(tail, 1, 3), _int(tail, 4, 3)
    new = permute((area - 200) * 800 + exchange - 200, _int(tail, 7, 4), F.lit(640000), F.lit(10000), key, "phone", invert)
    north = _let(new, lambda p: F.concat((F.floor(p["a"] / 800) + 200).cast("long").cast("string"), (p["a"] % 800 + 200).cast("string"), _pad(p["b"], 4)))
    other = permute_digits(tail, key, "phone", invert)
    return _refill(m, F.concat(F.substring(d, F.lit(1), lead), F.when(american, north).otherwise(other)))


def _shift(chars: Column, by: Column, key: str, kind: str, i: Column, sign: int) -> Column:
    """Letters and digits moved within their class by amounts that the other half and their place give."""

    def one(c: Column, k: Column) -> Column:
        code = F.ascii(c)

        def moved(base: int, size: int) -> Column:
            return F.char(F.pmod(code - base + sign * (_prf(key, kind, i, by, k) % size), F.lit(size)) + base)

        return F.when(c.rlike("^[a-z]$"), moved(97, 26)).when(c.rlike("^[A-Z]$"), moved(65, 26)).when(c.rlike("^[0-9]$"), moved(48, 10)).otherwise(c)

    return F.array_join(F.transform(F.filter(F.split(chars, ""), lambda c: c != ""), one), "")


def permute_string(text: Column, key: str, kind: str, invert: bool = False) -> Column:
    """A string permuted among those with letters and digits in the same places."""
    half = F.floor(F.length(text) / 2).cast("int")
    start = F.struct(F.substring(text, F.lit(1), half).alias("a"), F.substring(text, half + 1, F.length(text)).alias("b"))
    sign = -1 if invert else 1

    def step(s: Column, i: Column) -> Column:
        even = (i % 2) == 0
        return F.struct(
            F.when(even, _shift(s["a"], s["b"], key, kind, i, sign)).otherwise(s["a"]).alias("a"),
            F.when(even, s["b"]).otherwise(_shift(s["b"], s["a"], key, kind, i, sign)).alias("b"),
        )

    order = [F.lit(i) for i in (range(3, -1, -1) if invert else range(4))]
    return F.aggregate(F.array(*order), start, step, lambda s: F.concat(s["a"], s["b"]))


def _email(m: Column, key: str, invert: bool) -> Column:
    """Mailbox and host are permuted each for itself, so equal hosts stay linked, too."""
    local, domain = F.split_part(m, F.lit("@"), F.lit(1)), F.lower(F.split_part(m, F.lit("@"), F.lit(2)))
    top = F.regexp_extract(domain, r"\.[a-z]+$", 0)
    host = F.substring(domain, F.lit(1), F.length(domain) - F.length(top))
    return F.concat(permute_string(local, key, "mailbox", invert), F.lit("@"), permute_string(host, key, "host", invert), top)


_VALID = {"email": lambda m: F.lit(True), "iban": _iban_valid, "ssn": _ssn_valid, "date": _date_valid, "ip": _ip_valid, "phone": _phone_valid, "card": _card_valid}
_SWAP = {"email": _email, "iban": _iban, "ssn": _ssn, "date": _date, "ip": _ip, "phone": _phone, "card": _card}


def kind_of(m: Column) -> Column:
    """The kind of a match, or null where it fails its validation."""
    out = F.lit(None).cast("string")
    for kind in reversed(KINDS):
        out = F.when(m.rlike(f"^(?:{FORMATS[kind]})$") & F.coalesce(_VALID[kind](m), F.lit(False)), F.lit(kind)).otherwise(out)
    return out


def pseudonym(m: Column, kind: Column, key: str, invert: bool = False) -> Column:
    out = m
    for k in KINDS:
        out = F.when(kind == k, _SWAP[k](m, key, invert)).otherwise(out)
    return out


def pseudonymise(docs: DataFrame, key: str, text: str = "text", invert: bool = False) -> DataFrame:
    """``docs`` with the text's validated values replaced, and pii_counts: map of kind to number."""
    docs = without_columns(docs, "pii_counts")
    names = docs.columns
    at_m, at_k, at_s = (free_name(docs, c) for c in ("matches_", "kinds_", "swaps_"))
    signed = F.coalesce(F.col(text).rlike(SIGN), F.lit(False))
    no_match = F.array().cast("array<string>")
    found = docs.withColumn(at_m, F.when(signed, F.regexp_extract_all(F.col(text), F.lit(PATTERN), F.lit(0))).otherwise(no_match))
    kinds = found.withColumn(at_k, F.transform(at_m, kind_of))
    swapped = kinds.withColumn(at_s, F.zip_with(at_m, at_k, lambda m, k: pseudonym(m, k, key, invert)))
    pieces = F.split(F.col(text), PATTERN, -1)
    joined = F.array_join(F.zip_with(pieces, at_s, lambda p, s: F.concat(p, F.coalesce(s, F.lit("")))), "")
    done = swapped.withColumn(text, F.when(F.size(at_m) > 0, joined).otherwise(F.col(text)))

    def number(kind: str) -> Column:
        return F.size(F.filter(at_k, lambda x: x == kind)).cast("long")

    counts = F.map_from_arrays(F.array(*(F.lit(k) for k in KINDS)), F.array(*(number(k) for k in KINDS)))
    return done.withColumn("pii_counts", counts).select(*(F.col(f"`{c}`") for c in names), "pii_counts")
