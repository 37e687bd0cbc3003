"""Pseudonyms against a plain Python version, over whole tables, and texts made to be hard for a matcher."""

import calendar
import datetime
import hashlib
import random
import re

import pytest

pytest.importorskip("sigrules._tokenizer_assets")
from sigrules.llm import pii  # noqa: E402

KEY = "k"


def prf(kind, *parts):
    return int(hashlib.sha256("|".join([KEY, kind, *map(str, parts)]).encode()).hexdigest()[:14], 16)


def permute(a, b, size_a, size_b, kind):
    for i in range(pii.ROUNDS):
        if i % 2 == 0:
            a = (a + prf(kind, i, b) % size_a) % size_a
        else:
            b = (b + prf(kind, i, a) % size_b) % size_b
    return a, b


def permute_digits(d, kind):
    half = len(d) // 2
    rest = len(d) - half
    a, b = permute(int(d[:half] or 0), int(d[half:]), 10**half, 10**rest, kind)
    return (f"{a:0{half}d}" if half else "") + f"{b:0{rest}d}"


def digits(t):
    return re.sub("[^0-9]", "", t)


def refill(t, new):
    it = iter(new)
    return "".join(next(it) if "0" <= c <= "9" else c for c in t)


def luhn(d):
    return sum(sum(divmod(int(c) * (1 + k % 2), 10)) for k, c in enumerate(reversed(d)))


def country(t):
    return "".join(str(ord(c) - 55) for c in t[:2])


def shift(chars, by, kind, i):
    out = ""
    for k, c in enumerate(chars):
        for base, size in ((97, 26), (65, 26), (48, 10)):
            if base <= ord(c) < base + size:
                c = chr((ord(c) - base + prf(kind, i, by, k) % size) % size + base)
                break
        out += c
    return out


def permute_string(t, kind):
    a, b = t[: len(t) // 2], t[len(t) // 2 :]
    for i in range(4):
        if i % 2 == 0:
            a = shift(a, b, kind, i)
        else:
            b = shift(b, a, kind, i)
    return a + b


def date_of(t):
    if re.match("[0-9]{4}-", t):
        y, m, d = map(int, t.split("-"))
        turned = False
    elif "." in t and "/" in t:
        return None
    else:
        d, m, y = map(int, re.split("[./]", t))
        turned = "/" in t and d <= 12 < m
        if turned:
            d, m = m, d
    try:
        return datetime.date(y, m, d), turned
    except ValueError:
        return None


def new_date(t):
    (old, turned) = date_of(t)
    if (old.month, old.day) == (2, 29):
        leap = [datetime.date(y, 2, 29) for y in range(1900, 2100) if calendar.isleap(y)]
        new = leap[permute(0, leap.index(old), 1, len(leap), "leap day")[1]]
    else:
        days, months = next((d, m) for d in ((1, 9), (10, 12), (13, 31)) for m in ((1, 9), (10, 12)) if d[0] <= old.day <= d[1] and m[0] <= old.month <= m[1])
        cell = [(m, d) for m in range(months[0], months[1] + 1) for d in range(days[0], min(days[1], calendar.monthrange(1999, m)[1]) + 1)]
        y, at = permute(old.year - 1900, cell.index((old.month, old.day)), 200, len(cell), f"date{days[0]}-{months[0]}")
        new = datetime.date(1900 + y, *cell[at])
    if re.match("[0-9]{4}-", t):
        return new.isoformat()
    sep = re.search("[./]", t)[0]
    one, two = re.split("[./]", t)[:2]
    parts = (new.month, new.day) if turned else (new.day, new.month)
    return sep.join([*(str(v).zfill(len(o)) for v, o in zip(parts, (one, two), strict=True)), f"{new.year}"])


def replaced(t):
    """The pseudonym of a match and its kind, or the match and None."""
    for kind, pattern in pii.FORMATS.items():
        if not re.fullmatch(pattern, t):
            continue
        d = digits(t)
        if kind == "email":
            local, _, domain = t.partition("@")
            host, dot, top = domain.lower().rpartition(".")
            return permute_string(local, "mailbox") + "@" + permute_string(host, "host") + dot + top, kind
        if kind == "iban" and int(d[2:] + country(t) + d[:2]) % 97 == 1:
            body = permute_digits(d[2:], kind)
            return refill(t, f"{98 - int(body + country(t) + '00') % 97:02d}" + body), kind
        if kind == "ssn" and not re.search("^(000|666|9)|-00-|0000$", t):
            area, group, serial = map(int, t.split("-"))
            a, b = permute((area - (2 if area > 666 else 1)) * 99 + group - 1, serial - 1, 898 * 99, 9999, kind)
            area = a // 99 + 1
            return f"{area + (area >= 666):03d}-{a % 99 + 1:02d}-{b + 1:04d}", kind
        if kind == "date" and date_of(t):
            return new_date(t), kind
        if kind == "ip" and all(int(o) < 256 for o in t.split(".")):
            o = [int(x) for x in t.split(".")]
            a, b = permute(o[0] * 256 + o[1], o[2] * 256 + o[3], 65536, 65536, kind)
            return f"{a // 256}.{a % 256}.{b // 256}.{b % 256}", kind
        if kind == "phone" and 8 <= len(d) <= 15 and (not re.match("[0-9]{3}[ .-]", t) or re.fullmatch("[2-9][0-9]{2}[2-9][0-9]{6}", d)):
            american = re.fullmatch("1?[2-9][0-9]{2}[2-9][0-9]{6}", d) and len(d) in (10, 11) and (t[0] != "+" or t.startswith("+1"))
            lead = len(d) - 10 if american else 2 if t[0] == "+" else 0
            tail = d[lead:]
            if american:
                a, b = permute((int(tail[:3]) - 200) * 800 + int(tail[3:6]) - 200, int(tail[6:]), 640000, 10000, kind)
                return refill(t, d[:lead] + f"{a // 800 + 200}{a % 800 + 200}{b:04d}"), kind
            return refill(t, d[:lead] + permute_digits(tail, kind)), kind
        if kind == "card" and 13 <= len(d) <= 19 and luhn(d) % 10 == 0:
            body = d[0] + permute_digits(d[1:-1], kind)
            return refill(t, body + str(-luhn(body + "0") % 10)), kind
    return t, None


def plain(text):
    if text is None:
        return None, {k: 0 for k in pii.KINDS}
    counts = dict.fromkeys(pii.KINDS, 0)

    def one(m):
        new, kind = replaced(m[0])
        if kind:
            counts[kind] += 1
        return new

    return re.sub(pii.PATTERN, one, text), counts


@pytest.fixture(scope="module")
def spelt(spark):
    rng = random.Random(6)
    values = ["1.1.1970", "01.01.1970", "1970-01-01", "02/28/2021", "29/2/2000", "2/29/2096", "30.2.1999", "12/12/1912", "1.1/1970", "31.12.2099", "10.9.1900"]
    for _ in range(400):
        day = datetime.date(1900, 1, 1) + datetime.timedelta(rng.randrange(73049))
        values.append(rng.choice((f"{day:%d.%m.%Y}", f"{day.day}.{day.month}.{day.year}", f"{day.month}/{day.day}/{day.year}", f"{day:%d/%m/%Y}", f"{day:%Y-%m-%d}", f"{day.day}/{day.month:02d}/{day.year}")))
    values += ["a.b-7@Mail1.Example.org", "x" * 90 + "@y.org", "4012429011158754", "4012-4290-1115-8754", "43.203.110.141", "+1 (784) 555-9263", "784-555-9263", "+49 30 123456", "123-45-6789", "900-12-3456", "DE89 3704 0044 0532 0130 00", "667-01-0001"]
    return values


def test_equal_to_the_plain_version_on_whole_tables(spark, sf, spelt):
    docs = spark.read.parquet(f"{sf}/documents.parquet").select("doc_id", "text").union(spark.createDataFrame([(10**6 + k, f"see {v}, or") for k, v in enumerate(spelt)], "doc_id long, text string"))
    source = {r.doc_id: r.text for r in docs.collect()}
    got = pii.pseudonymise(docs, KEY).collect()
    assert len(got) == len(source) and sum(sum(r.pii_counts.values()) for r in got) > 300
    for r in got:
        assert (r.text, r.pii_counts) == plain(source[r.doc_id]), (source[r.doc_id] or "")[:200]


def test_every_spelling_comes_back(spark, spelt):
    df = spark.createDataFrame([(v,) for v in spelt], "text string")
    there = pii.pseudonymise(df, KEY)
    back = pii.pseudonymise(there.withColumnRenamed("pii_counts", "first"), KEY, invert=True)
    lower = lambda v: v if "@" not in v else v.partition("@")[0] + "@" + v.partition("@")[2].lower()
    assert sorted(r.text for r in back.collect()) == sorted(map(lower, spelt))
    assert sum(r.text != v for r, v in zip(there.collect(), spelt, strict=True)) > 0.97 * (len(spelt) - 4)
    linked = pii.pseudonymise(spark.createDataFrame([("1.1.1970 01.01.1970 1970-01-01",)], "text string"), KEY).first().text.split(" ")
    assert len({date_of(x)[0] for x in linked}) == 1


@pytest.mark.parametrize("run", ["a.", "a-", "1.", "1-", "1 ", "+1", "a@", "x@a.", "(1)", "A1", "9", "ab"])
def test_long_runs_neither_overflow_nor_stall(spark, run):
    texts = [run * 60_000, "x@" + run * 60_000, run * 60_000 + "@x.org", "DE89 " + run * 30_000]
    df = spark.createDataFrame([(t,) for t in texts], "text string")
    got = [r.text for r in pii.pseudonymise(df, KEY).collect()]
    assert all(len(a) == len(b) for a, b in zip(got, texts, strict=True))
