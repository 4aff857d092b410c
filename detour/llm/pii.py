"""PII pseudonyms that keep their format, in DataFrame operations only.

Finds e-mail addresses, payment card numbers (Luhn-valid), North-American phone numbers, social
security numbers, IPv4 addresses, IBANs (mod-97-valid) and dates. Each value found is put
through a keyed Feistel network within its own format: a card becomes another Luhn-valid card of equal length
and grouping, a date another date in the same layout, and so on. The permutation depends only
on the key, the kind and the value's canonical form, so equal values keep equal pseudonyms
across documents, and separators stay where they are.

One pass of a pattern marks the matches of a text; it is cut at the marks, and every other part is
replaced. A Feistel network over digit strings of any length uses two halves and ROUNDS rounds of a
SHA-256 digest of the key; odd lengths alternate which half is replaced. Values that fill only part of their
digits' range are numbered and permuted below their number by a network of two radices: dates (days,
walked on until the day is one of them), social security numbers (no area 000, 666 or 9xx, no group 00, no
serial 0000), and phone numbers, where those the numbering plan allows (area and exchange from 200 on)
and those it does not are permuted apart. So a pseudonym passes the checks that its value passed.
E-mail local parts are permuted letter by letter, their domains stay; case makes no difference to the letters that come out.

Null texts stay null, empty ones empty. Candidates that fail validation stay as they are. Very long texts and
long runs of any one character take time in proportion to their length: no pattern tries a place again, and of a
domain of over 127 labels the first 127 count. Repeated rows get equal results, and nothing depends on the order
of rows, so there are no ties. Extra columns pass through, but for clashes with the added one, which replaces
them. Empty tables give empty results.
"""

from __future__ import annotations

import functools
import math

from pyspark.sql import Column, DataFrame, SparkSession, functions as F

ROUNDS = 6
#: The setting that names the key, and the key of the registered queries where it is unset: synthetic tables need no secret.
KEY_SETTING, OPEN_KEY = "spark.detour.pii.key", "open-key-for-synthetic-tables"

# Patterns of each kind, tried in this order
EMAIL = r"(?<![A-Za-z0-9._%+\-])[A-Za-z0-9._%+\-]++@[A-Za-z0-9\-]++(?:\.[A-Za-z0-9\-]++){0,126}\.[A-Za-z]{2,}+"
IBAN = r"(?<![A-Za-z0-9])[A-Z]{2}[0-9]{2}(?: ?[A-Z0-9]{4}){2,7}(?: ?[A-Z0-9]{1,3})?(?![A-Za-z0-9])"
DATE = (
    r"(?<![0-9.\-/])(?:(?:19|20)[0-9]{2}-[0-9]{2}-[0-9]{2}|[0-9]{2}/[0-9]{2}/(?:19|20)[0-9]{2}"
    r"|[0-9]{2}\.[0-9]{2}\.(?:19|20)[0-9]{2})(?![0-9\-/]|\.[0-9])"
)
SSN = r"(?<![0-9\-])[0-9]{3}-[0-9]{2}-[0-9]{4}(?![0-9\-])"
PHONE = r"(?<![0-9+])(?:\+1[ .\-]?)?(?:\([0-9]{3}\)[ ]?|[0-9]{3}[.\-])[0-9]{3}[ .\-][0-9]{4}(?![0-9])"
IPV4 = r"(?<![0-9.])(?:[0-9]{1,3}\.){3}[0-9]{1,3}(?![0-9]|\.[0-9])"
CARD = r"(?<![0-9A-Za-z])[0-9](?:[ \-]?[0-9]){12,18}(?![0-9A-Za-z])"
#: All kinds but e-mail start with one of these characters, and hold a digit.
NUMBERS = r"(?=[A-Z0-9+(])(?:" + "|".join(f"(?:{p})" for p in (IBAN, DATE, SSN, PHONE, IPV4, CARD)) + ")"
ANY = f"(?:{EMAIL})|{NUMBERS}"

# Marks around matches: a text's own first character of them is followed by _OWN, so marks are never its own.
_FLAG, _OWN, _MARK = "\x01", "\x01\x02", "\x01\x03"


def _noise(key: str, kind: str, rnd: Column, half: Column) -> Column:
    """A keyed round value of 60 bits."""
    digest = F.sha2(F.concat(F.lit(f"{key}|{kind}|"), rnd.cast("string"), F.lit("|"), half.cast("string")).cast("binary"), 256)
    return F.conv(F.substring(digest, 1, 15), 16, 10).cast("long")


def feistel_digits(digits: Column, key: str, kind: str) -> Column:
    """A keyed permutation of the digit strings of each length up to 30."""
    n = F.length(digits)
    left_size = (n / 2).cast("int")
    right_size = n - left_size
    left = F.substring(digits, F.lit(1), left_size)
    right = F.substring(digits, left_size + 1, right_size)

    def moved(half, other, r):
        size = F.length(half)
        # a half without digits (one-digit strings) stays empty
        add = lambda limit: F.pmod(_as_long(half) + F.pmod(_noise(key, kind, r, other), limit), limit)
        return F.when(size > 0, _padded(_let(F.pow(F.lit(10.0), size).cast("long"), add), size)).otherwise(F.lit(""))

    return _rounds(left, right, moved, lambda a, b: F.concat(a, b))


def _rounds(left: Column, right: Column, moved, finish, rounds: int = ROUNDS) -> Column:
    """finish(left, right) after an even number of rounds; each puts moved(half, the other half, round) in a half's place, the left one first."""
    # halves change places every round, so one expression serves them all
    step = lambda s, r: F.struct(s["b"].alias("a"), moved(s["a"], s["b"], r).alias("b"))
    start = F.struct(left.alias("a"), right.alias("b"))
    return F.aggregate(F.sequence(F.lit(0), F.lit(rounds - 1)), start, step, lambda s: finish(s["a"], s["b"]))


def _as_long(s: Column) -> Column:
    return F.when(F.length(s) > 0, s).otherwise(F.lit("0")).cast("long")


def _let(value: Column, f) -> Column:
    """f(value) with value computed once."""
    return F.transform(F.array(value), lambda v: f(v))[0]


@functools.cache
def _radices(bound: int) -> tuple[int, int]:
    """Two radices with the least product that is not below the bound, neither much larger than the other."""
    root = max(2, math.isqrt(max(1, bound - 1)) + 1)
    return min(((a, max(2, -(-bound // a))) for a in range(max(2, root // 2), root + 1)), key=lambda p: (p[0] * p[1], p[1]))


def feistel_below(value: Column, bound: int, key: str, kind: str) -> Column:
    """A keyed permutation of 0 .. bound-1 by cycle walking over a mixed-radix Feistel network."""
    a, b = _radices(bound)

    def moved(half, other, r):
        radix = F.when(r % 2 == 0, F.lit(a)).otherwise(F.lit(b)).cast("long")
        return F.pmod(half + F.pmod(_noise(key, kind, r, other), radix), radix)

    def walk(v):
        return _rounds(F.floor(v / b).cast("long"), F.pmod(v, F.lit(b)).cast("long"), moved, lambda x, y: x * b + y)

    first = _let(value.cast("long"), walk)
    # a walk from inside meets each of the a * b - bound numbers outside at most once, so it ends inside
    outside = a * b - bound
    if not outside:
        return first
    again = lambda acc, _: F.when(acc < bound, acc).otherwise(walk(acc))
    return F.aggregate(F.sequence(F.lit(1), F.lit(outside)), first, again)


def luhn_sum(digits: Column) -> Column:
    n = F.length(digits)

    def term(i):
        d = F.substring(digits, i, F.lit(1)).cast("int")
        twice = F.when((n - i) % 2 == 1, d * 2).otherwise(d)
        return F.when(twice > 9, twice - 9).otherwise(twice)

    return F.aggregate(F.transform(F.sequence(F.lit(1), n), term), F.lit(0), lambda a, x: a + x)


def _refill(shape: Column, digits: Column) -> Column:
    """shape with its digits replaced, in order, by those of ``digits``."""
    chars = F.split(shape, "")
    seed = F.struct(F.lit("").alias("out"), F.lit(1).alias("at"))

    def put(acc, c):
        is_digit = c.rlike("^[0-9]$")
        return F.struct(
            F.concat(acc["out"], F.when(is_digit, F.substring(digits, acc["at"], F.lit(1))).otherwise(c)).alias("out"),
            (acc["at"] + F.when(is_digit, 1).otherwise(0)).alias("at"),
        )

    return F.aggregate(chars, seed, put, lambda acc: acc["out"])


def _card(m: Column, key: str) -> Column:
    digits = F.regexp_replace(m, "[^0-9]", "")

    def permuted(d):
        body = feistel_digits(F.substring(d, F.lit(1), F.length(d) - 1), key, "card")
        check = lambda b: F.concat(b, F.pmod(-luhn_sum(F.concat(b, F.lit("0"))), F.lit(10)).cast("string"))
        return F.when(luhn_sum(d) % 10 == 0, _refill(m, _let(body, check))).otherwise(m)

    return _let(digits, permuted)


def _digits_at(text: Column, start: int, size: int) -> Column:
    return F.substring(text, start, size).cast("long")


def _padded(number: Column, size: int) -> Column:
    return F.lpad(number.cast("string"), size, "0")


def _phone(m: Column, key: str) -> Column:
    """Country code and separators stay. Of the 10**10 numbers, those with area and exchange from 200 on
    are permuted among themselves, and so are the others."""
    country = F.regexp_extract(m, r"^(\+1[ .\-]?)", 1)
    rest = F.substring(m, F.length(country) + 1, F.length(m))
    digits = F.regexp_replace(rest, "[^0-9]", "")

    def permuted(d):
        area, exchange, line = _digits_at(d, 1, 3), _digits_at(d, 4, 3), _digits_at(d, 7, 4)
        made = lambda a, e, n: F.concat(_padded(a, 3), _padded(e, 3), _padded(n, 4))
        part = lambda v, *sizes: F.pmod(F.floor(v / math.prod(sizes[1:])).cast("long"), F.lit(sizes[0]))
        good = feistel_below(((area - 200) * 800 + exchange - 200) * 10_000 + line, 800 * 800 * 10_000, key, "phone")
        # the others: areas below 200 with any exchange first, then the areas above with exchanges below 200
        low = 200 * 1000 * 10_000
        rank = F.when(area < 200, (area * 1000 + exchange) * 10_000 + line).otherwise(low + ((area - 200) * 200 + exchange) * 10_000 + line)
        odd = feistel_below(rank, low + 800 * 200 * 10_000, key, "phone beyond the plan")
        as_good = lambda v: made(part(v, 800, 800, 10_000) + 200, part(v, 800, 10_000) + 200, part(v, 10_000))

        def as_odd(v):
            first = made(part(v, 200, 1000, 10_000), part(v, 1000, 10_000), part(v, 10_000))
            over = v - low
            return F.when(v < low, first).otherwise(made(part(over, 800, 200, 10_000) + 200, part(over, 200, 10_000), part(over, 10_000)))

        return F.when((area >= 200) & (exchange >= 200), _let(good, as_good)).otherwise(_let(odd, as_odd))

    return F.concat(country, _refill(rest, _let(digits, permuted)))


def _ipv4(m: Column, key: str) -> Column:
    octets = F.split(m, r"\.")
    valid = F.forall(octets, lambda o: o.cast("int") <= 255)
    value = F.aggregate(octets, F.lit(0).cast("long"), lambda a, o: a * 256 + o.cast("long"))

    def dotted(v):
        return F.concat_ws(".", *[(F.pmod(F.shiftright(v, s), F.lit(256))).cast("string") for s in (24, 16, 8, 0)])

    return F.when(valid, _let(_feistel_bits(value, 16, key, "ipv4"), dotted)).otherwise(m)


def _feistel_bits(value: Column, half: int, key: str, kind: str) -> Column:
    """A keyed permutation of the numbers of 2 * half bits."""
    mask = (1 << half) - 1
    mixed = lambda a, b, r: a.bitwiseXOR(_noise(key, kind, r, b).bitwiseAND(F.lit(mask)))
    joined = lambda a, b: F.shiftleft(a, half).bitwiseOR(b)
    return _rounds(F.shiftright(value, half), value.bitwiseAND(F.lit(mask)), mixed, joined)


# Dates that pseudonyms come from, 1900-01-01 to 2099-12-31
_FIRST_DAY, _DAYS = "1900-01-01", 73049


def _date(m: Column, key: str) -> Column:
    cut = lambda *parts: F.concat_ws("-", *[F.substring(m, start, size) for start, size in parts])
    iso = F.when(m.contains("-"), m).when(m.contains("/"), cut((7, 4), (1, 2), (4, 2))).otherwise(cut((7, 4), (4, 2), (1, 2)))
    day = F.datediff(iso.try_cast("date"), F.lit(_FIRST_DAY).cast("date"))

    def back(n):
        d = F.date_add(F.lit(_FIRST_DAY).cast("date"), n.cast("int"))
        slashed = F.when(m.contains("/"), F.date_format(d, "MM/dd/yyyy")).otherwise(F.date_format(d, "dd.MM.yyyy"))
        return F.when(m.contains("-"), F.date_format(d, "yyyy-MM-dd")).otherwise(slashed)

    return F.when(day.isNotNull(), _let(feistel_below(day, _DAYS, key, "date"), back)).otherwise(m)


def _shifted(c: Column, noise: Column) -> Column:
    code = F.ascii(c)
    moved = lambda first, size: F.char(F.pmod(code - first + noise, F.lit(size)) + first)
    return F.when(c.rlike("^[a-z]$"), moved(97, 26)).when(c.rlike("^[A-Z]$"), moved(65, 26)).when(c.rlike("^[0-9]$"), moved(48, 10)).otherwise(c)


def _email(m: Column, key: str) -> Column:
    local, domain = F.substring_index(m, "@", 1), F.substring_index(m, "@", -1)
    # four passes over the local part, a half at a time and keyed by the other: a Feistel network of letters
    half = (F.length(local) / 2).cast("int")
    a, b = F.substring(local, F.lit(1), half), F.substring(local, half + 1, F.length(local))

    def moved(mine, other, r):
        # one digest a pass; the characters' own noise is drawn from it by their places
        letters = lambda n: F.transform(F.split(mine, ""), lambda c, i: _shifted(c, F.abs(F.xxhash64(n, i) % 1_000_003)))
        return F.array_join(_let(_noise(key, "mail", r, F.lower(other)), letters), "")

    return _rounds(a, b, moved, lambda x, y: F.concat(x, y, F.lit("@"), domain), 4)


def _mod97(s: Column) -> Column:
    def put(acc, c):
        letter = F.when(c.rlike("^[A-Z]$"), (acc * 100 + F.ascii(c) - 55) % 97).otherwise(acc)
        return F.when(c.rlike("^[0-9]$"), (acc * 10 + F.ascii(c) - 48) % 97).otherwise(letter)

    return F.aggregate(F.split(s, ""), F.lit(0), put)


def _iban(m: Column, key: str) -> Column:
    flat = F.regexp_replace(m, " ", "")

    def made(f):
        country, tail = F.substring(f, 1, 2), F.substring(f, 5, 40)
        digits = F.regexp_replace(tail, "[^0-9]", "")
        new_tail = F.when(F.length(digits) > 0, _refill(tail, feistel_digits(digits, key, "iban"))).otherwise(tail)
        check = lambda t: _padded(F.lit(98) - _mod97(F.concat(t, country, F.lit("00"))), 2)
        # an IBAN has 34 characters at most, so 30 digits behind its check digits
        valid = (_mod97(F.concat(tail, F.substring(f, 1, 4))) == 1) & (F.length(f) <= 34)
        return F.when(valid, _respace(m, _let(new_tail, lambda t: F.concat(country, check(t), t)))).otherwise(m)

    return _let(flat, made)


def _respace(shape: Column, flat: Column) -> Column:
    seed = F.struct(F.lit("").alias("out"), F.lit(1).alias("at"))

    def put(acc, c):
        blank = c == " "
        char = F.when(blank, c).otherwise(F.substring(flat, acc["at"], F.lit(1)))
        return F.struct(F.concat(acc["out"], char).alias("out"), (acc["at"] + F.when(blank, 0).otherwise(1)).alias("at"))

    return F.aggregate(F.split(shape, ""), seed, put, lambda acc: acc["out"])


# Areas, groups and serials that social security numbers have
_SSN_AREAS, _SSN_GROUPS, _SSN_SERIALS = 898, 99, 9999


def _ssn(m: Column, key: str) -> Column:
    valid = ~m.rlike(r"^(000|666|9[0-9]{2})-|-00-|-0000$")
    area = _digits_at(m, 1, 3)
    # areas are numbered from 0 without 000 and 666
    nth = area - F.when(area > 666, 2).otherwise(1)
    value = (nth * _SSN_GROUPS + _digits_at(m, 5, 2) - 1) * _SSN_SERIALS + _digits_at(m, 8, 4) - 1

    def back(v):
        a = F.floor(v / (_SSN_GROUPS * _SSN_SERIALS)).cast("long")
        group, serial = F.pmod(F.floor(v / _SSN_SERIALS).cast("long"), F.lit(_SSN_GROUPS)) + 1, F.pmod(v, F.lit(_SSN_SERIALS)) + 1
        return F.concat_ws("-", _padded(a + F.when(a >= 665, 2).otherwise(1), 3), _padded(group, 2), _padded(serial, 4))

    return F.when(valid, _let(feistel_below(value, _SSN_AREAS * _SSN_GROUPS * _SSN_SERIALS, key, "ssn"), back)).otherwise(m)


def kind_of(m: Column) -> Column:
    return (
        F.when(m.contains("@"), "email").when(m.rlike("^[A-Z]{2}[0-9]{2}"), "iban").when(m.rlike(f"^{DATE}$"), "date")
        .when(m.rlike(r"^[0-9]{3}-[0-9]{2}-[0-9]{4}$"), "ssn").when(m.rlike(f"^{PHONE}$"), "phone").when(m.rlike(r"^[0-9]+\.[0-9]+\.[0-9]+\.[0-9]+$"), "ipv4").otherwise("card")
    )


def pseudonym(m: Column, key: str) -> Column:
    """The replacement of one match."""
    kind = kind_of(m)
    return (
        F.when(kind == "email", _email(m, key)).when(kind == "iban", _iban(m, key)).when(kind == "date", _date(m, key))
        .when(kind == "ssn", _ssn(m, key)).when(kind == "phone", _phone(m, key)).when(kind == "ipv4", _ipv4(m, key)).otherwise(_card(m, key))
    )


def _parts(text: Column) -> Column:
    """A text cut at its matches: every other part, from the second on, is one. Null if there can be none."""
    own = F.replace(text, F.lit(_FLAG), F.lit(_OWN))
    marked = lambda pattern: F.regexp_replace(own, f"({pattern})", f"{_MARK}$1{_MARK}")
    found = F.when(text.contains("@"), marked(ANY)).when(text.rlike("[0-9]"), marked(NUMBERS))
    return F.split(found, _MARK, -1)


def session_key(spark: SparkSession) -> str:
    return spark.conf.get(KEY_SETTING, None) or OPEN_KEY


def replace(docs: DataFrame, key: str, text: str = "text") -> DataFrame:
    """docs with the text column rewritten and n_replaced added. Pseudonyms can be traced back by whoever has the key."""
    if not key:
        raise ValueError("pseudonyms need a key")
    cols = [c for c in docs.columns if c.lower() != "n_replaced"]
    mine = "_pii"
    while mine in (c.lower() for c in cols):
        mine += "_"

    def made(parts):
        # a mark's own characters can't be in a match, so only the parts between hold them
        put = lambda p, i: F.when(i % 2 == 1, pseudonym(p, key)).otherwise(F.replace(p, F.lit(_OWN), F.lit(_FLAG)))
        new = lambda ps: F.transform(ps, put)
        changed = lambda ps, ns: F.size(F.filter(F.sequence(F.lit(1), F.size(ps) - 1, F.lit(2)), lambda i: F.get(ps, i) != F.get(ns, i)))
        both = lambda ps: _let(new(ps), lambda ns: F.struct(F.array_join(ns, "").alias("text"), changed(ps, ns).alias("n")))
        return F.when(F.size(parts) > 1, _let(parts, both))

    x = docs.select(*cols, _let(_parts(F.col(text)), made).alias(mine))
    new_text = F.coalesce(F.col(f"{mine}.text"), F.col(text))
    return x.select(*[new_text.alias(c) if c == text else F.col(c) for c in cols], F.coalesce(F.col(f"{mine}.n"), F.lit(0)).cast("long").alias("n_replaced"))
