"""Pseudonyms against a twin in plain Python, and odd texts."""

import datetime
import functools
import hashlib
import math
import re
import time

import pytest
from pyspark.sql import functions as F

from detour.llm import pii

KEY = "a test's key"


def noise(kind, rnd, half, key=KEY):
    return int(hashlib.sha256(f"{key}|{kind}|{rnd}|{half}".encode()).hexdigest()[:15], 16)


def digits_twin(d, kind):
    cut = len(d) // 2
    halves = [d[:cut], d[cut:]]
    for r in range(6):
        mine = r % 2
        size = len(halves[mine])
        if size:
            halves[mine] = str((int(halves[mine]) + noise(kind, r, halves[1 - mine])) % 10**size).zfill(size)
    return "".join(halves)


@functools.cache
def radices(bound):
    root = math.isqrt(bound - 1) + 1
    return min(((a, -(-bound // a)) for a in range(root // 2, root + 1)), key=lambda p: (p[0] * p[1], p[1]))


def below_twin(v, bound, kind):
    a, b = radices(bound)
    while True:
        x, y = divmod(v, b)
        for r in range(6):
            if r % 2 == 0:
                x = (x + noise(kind, r, y)) % a
            else:
                y = (y + noise(kind, r, x)) % b
        v = x * b + y
        if v < bound:
            return v


def refill(shape, new):
    it = iter(new)
    return "".join(next(it) if c.isdigit() else c for c in shape)


def luhn_ok(d):
    return sum(sum(divmod(2 * int(c), 10)) if k % 2 else int(c) for k, c in enumerate(reversed(d))) % 10 == 0


def mod97(s):
    return int("".join(str(int(c, 36)) for c in s)) % 97


def card(m):
    d = re.sub("[^0-9]", "", m)
    if not luhn_ok(d):
        return m
    body = digits_twin(d[:-1], "card")
    return refill(m, next(body + c for c in "0123456789" if luhn_ok(body + c)))


def ssn(m):
    a, g, s = map(int, m.split("-"))
    if a in (0, 666) or a >= 900 or not g or not s:
        return m
    areas = [x for x in range(1, 900) if x != 666]
    v = below_twin((areas.index(a) * 99 + g - 1) * 9999 + s - 1, 898 * 99 * 9999, "ssn")
    return f"{areas[v // (99 * 9999)]:03}-{v // 9999 % 99 + 1:02}-{v % 9999 + 1:04}"


def phone(m):
    country = re.match(r"(\+1[ .\-]?)?", m).group()
    rest = m[len(country):]
    d = re.sub("[^0-9]", "", rest)
    a, e, n = int(d[:3]), int(d[3:6]), int(d[6:])
    if a >= 200 and e >= 200:
        v = below_twin(((a - 200) * 800 + e - 200) * 10**4 + n, 64 * 10**8, "phone")
        new = f"{v // (8 * 10**6) + 200:03}{v // 10**4 % 800 + 200:03}{v % 10**4:04}"
    else:
        rank = (a * 1000 + e) * 10**4 + n if a < 200 else 2 * 10**9 + ((a - 200) * 200 + e) * 10**4 + n
        v = below_twin(rank, 36 * 10**8, "phone beyond the plan")
        w = v - 2 * 10**9
        new = f"{v // 10**7:03}{v // 10**4 % 1000:03}{v % 10**4:04}" if w < 0 else f"{w // (2 * 10**6) + 200:03}{w // 10**4 % 200:03}{w % 10**4:04}"
    return country + refill(rest, new)


def date(m):
    form = "%Y-%m-%d" if "-" in m else "%m/%d/%Y" if "/" in m else "%d.%m.%Y"
    try:
        day = datetime.datetime.strptime(m, form)
    except ValueError:
        return m
    first = datetime.datetime(1900, 1, 1)
    return (first + datetime.timedelta(below_twin((day - first).days, 73049, "date"))).strftime(form)


def iban(m):
    flat = m.replace(" ", "")
    if len(flat) > 34 or mod97(flat[4:] + flat[:4]) != 1:
        return m
    tail = flat[4:]
    tail = refill(tail, digits_twin(re.sub("[^0-9]", "", tail), "iban"))
    it = iter(flat[:2] + f"{98 - mod97(tail + flat[:2] + '00'):02}" + tail)
    return "".join(c if c == " " else next(it) for c in m)


def address(m):
    octets = [int(o) for o in m.split(".")]
    if max(octets) > 255:
        return m
    a, b = octets[0] * 256 + octets[1], octets[2] * 256 + octets[3]
    for r in range(6):
        a, b = b, a ^ (noise("ipv4", r, b) & 0xFFFF)
    return f"{a >> 8}.{a & 255}.{b >> 8}.{b & 255}"


TWINS = (("IBAN", iban), ("DATE", date), ("SSN", ssn), ("PHONE", phone), ("IPV4", address), ("CARD", card))


def twin(text):
    """The text with every value but e-mail replaced, and its e-mail addresses' places left to the caller."""

    def put(m):
        for name, f in TWINS:
            if m.group(name) is not None:
                return f(m.group())
        return m.group()

    pattern = "|".join(f"(?P<{n}>{p})" for n, p in [("EMAIL", pii.EMAIL), *((n, getattr(pii, n)) for n, _ in TWINS)])
    return re.sub(pattern, put, text)


def without_mail(text):
    return re.sub(pii.EMAIL, "@", text)


def replaced(spark, texts, key=KEY):
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string").repartition(4)
    return [r.text for r in pii.replace(df, key).orderBy("doc_id").collect()]


def test_equals_its_twin_on_the_table_and_on_made_values(spark, sf):
    texts = [r.text for r in spark.read.parquet(f"{sf}/documents.parquet").select("text").collect()]
    texts += [f"on {1900 + k % 200}-{k % 12 + 1:02}-{k % 28 + 1:02} or {k % 28 + 1:02}.{k % 12 + 1:02}.{1900 + k % 200}, {k % 13:02}/{k % 32:02}/2001" for k in range(300)]
    texts += [f"{k * 7 % 1000:03}-{k % 101 % 100:02}-{k * 13 % 10000:04} (2{k % 100:02}) 3{k % 77:02}-{k:04} +1 {k % 999:03}-{k * 3 % 999:03}-{k:04}" for k in range(300)]
    texts += [f"{k % 300}.{k % 256}.0.{k % 7}, 4{k:015} 4{k * 9973 % 10**11:011}{k % 10}{k % 7}{k % 3}" for k in range(300)]
    for got, text in zip(replaced(spark, texts), texts):
        assert without_mail(got) == without_mail(twin(text)), text


def test_long_ibans_are_replaced(spark):
    made = []
    for country, size in (("RU", 29), ("MT", 27), ("DE", 18), ("XX", 30), ("XX", 31)):
        tail = ("123456789" * 4)[:size]
        made.append(f"{country}{98 - mod97(tail + country + '00'):02}{tail}")
    got = replaced(spark, [f"to {m} now" for m in made])
    for m, g in zip(made, got):
        new = g[3:-4]
        assert (new == m) == (len(m) > 34) and len(new) == len(m) and mod97(new[4:] + new[:4]) == 1
        assert new == iban(m)


def test_numbers_stay_within_their_valid_sets(spark):
    n = 20000
    areas = [x for x in range(1, 900) if x != 666]
    ssns = [f"{areas[k % 898]:03}-{k % 99 + 1:02}-{k % 9999 + 1:04}" for k in range(n)]
    got = replaced(spark, ssns)
    assert len(set(got)) == len(set(ssns)) and not any(re.search(r"^(000|666|9..)-|-00-|-0000$", g) for g in got)
    phones = [f"({k * 31 % 1000:03}) {k * 17 % 1000:03}-{k % 10000:04}" for k in range(n)]
    got = replaced(spark, phones)
    assert len(set(got)) == len(set(phones))
    planned = lambda p: p[1] > "1" and p[6] > "1"
    assert [planned(p) for p in phones] == [planned(g) for g in got]


def test_very_long_runs_take_linear_time(spark):
    texts = ["a" * 1_000_000, "a@" * 300_000, "a." * 300_000 + "@", "1-" * 300_000, "x@" + "a." * 300_000, "12 " * 300_000, "A1" * 300_000]
    began = time.perf_counter()
    got = replaced(spark, texts)
    assert time.perf_counter() - began < 60
    assert all(len(g) == len(t) for g, t in zip(got, texts))


def test_mail_case_and_marks_of_the_text_itself(spark):
    a, b, c, d = replaced(spark, ["Ann.Lee7@x.org", "ann.lee7@x.org", "\x01\x03 4111111111111111 \x01\x02\x01", "no match \x01\x03\x01"])
    assert a.lower() == b and a != b and a.endswith("@x.org") and a != "Ann.Lee7@x.org"
    assert c == f"\x01\x03 {card('4111111111111111')} \x01\x02\x01" and d == "no match \x01\x03\x01"
    lone = replaced(spark, [f"{x}@x.org" for x in "abcdefghij"])
    assert len(set(lone)) == 10


def test_odd_tables(spark):
    df = spark.createDataFrame([(None, None), (1, ""), (1, ""), (2, "1.2.3.4")], "doc_id long, text string")
    df = df.withColumn("N_Replaced", F.lit("clash")).withColumn("_pii", F.lit(1)).withColumn("x", F.lit(None))
    out = pii.replace(df, KEY)
    assert out.columns == ["doc_id", "text", "_pii", "x", "n_replaced"]
    assert sorted((r.text or "", r.n_replaced) for r in out.collect()) == [("", 0), ("", 0), ("", 0), (address("1.2.3.4"), 1)]
    assert pii.replace(df.where("false"), KEY).count() == 0
    with pytest.raises(ValueError):
        pii.replace(df, "")
