"""Format-preserving pseudonyms for validated numbers, dates and addresses.

A value is found by form, validated by its own rule (check digit, calendar, ranges), read as a row of
symbols with a radix each, and put through an alternating Feistel network whose round function is a
keyed hash: a permutation of all values of its form, so equal values stay equal in every document and
distinct ones distinct, and the written form (separators, letter case, length) stays. Card numbers get
their check digit again, dates stay dates, and what fails validation stays as it is.

All of it is column functions inside one projection: matches and the gaps between them come from the
same expression, so a text is taken apart and put together in place, at any length, without a
shuffle. A null text stays null; a text without a value stays byte for byte. Other columns, null ids
and repeated rows pass as they are.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import escaped, free_name

ROUNDS = 10
#: Whole Gregorian cycles of 400 years have 189 * 773 days.
CYCLE_FROM, CYCLE_TO, CYCLE_RADIX = "1800-01-01", "2199-12-31", (189, 773)

#: The forms, first match wins. Dates are year first, or day and month before the year.
_FREE = r"(?<![A-Za-z0-9])"
_END = r"(?![A-Za-z0-9])"
FORMS = {
    "email": r"(?<![A-Za-z0-9._%+-])[A-Za-z0-9](?:[A-Za-z0-9._%+-]{0,63})@(?:[A-Za-z0-9-]{1,63}\.){1,8}[A-Za-z]{2,24}(?![A-Za-z0-9-])",
    "ip": r"(?<![A-Za-z0-9.])\d{1,3}\.\d{1,3}\.\d{1,3}\.\d{1,3}(?![A-Za-z0-9]|\.\d)",
    "date": rf"{_FREE}(?<![\d./-])(?:\d{{4}}([./-])\d{{2}}\1\d{{2}}|\d{{2}}([./-])\d{{2}}\2\d{{4}})(?![./-]?\d){_END}",
    "ssn": rf"{_FREE}(?<![\d-])\d{{3}}-\d{{2}}-\d{{4}}(?!-?\d){_END}",
    "phone": rf"(?<![A-Za-z0-9+])(?:\+1[ .-]?\(?\d{{3}}\)?[ .-]?\d{{3}}[ .-]?\d{{4}}|\+\d{{1,3}}[ .-]?(?:\(\d{{1,4}}\)[ .-]?)?\d{{2,4}}(?:[ .-]?\d{{2,4}}){{1,4}}|\(\d{{3}}\) ?\d{{3}}-\d{{4}}|\d{{3}}-\d{{3}}-\d{{4}}){_END}",
    "card": rf"{_FREE}(?:\d{{13,19}}|\d{{4}}([ -])\d{{4}}\3\d{{4}}\3\d{{4}}|\d{{4}}[ -]\d{{6}}[ -]\d{{5}}){_END}",
}
PATTERN = "|".join(f"(?:{p})" for p in FORMS.values())


def _let(value: Column, body: Callable[[Column], Column]) -> Column:
    """``body`` of ``value``, which is then worked out once and not wherever the body names it."""
    return F.get(F.transform(F.array(value), body), F.lit(0))


def _chars(s: Column) -> Column:
    return F.filter(F.split(s, ""), lambda c: c != "")


def _digits(s: Column) -> Column:
    return F.transform(_chars(s), lambda c: c.cast("int"))


def feistel(symbols: Column, radix: Column, tweak: Column, key: str, rounds: int = ROUNDS) -> Column:
    """Permutes an array of ints, each below the radix at its place.

    The halves take turns: every symbol of one half is shifted by a hash of the key, the tweak, the
    round, its place and the whole other half.
    """
    def shifted(own: Column, other: Column, r: Column, t: Column, i: Column) -> Column:
        def one(seed: Column) -> Column:
            def shift(x: Column, k: Column) -> Column:
                h = F.conv(F.substring(F.sha2(F.concat_ws("/", seed, k.cast("string")), 256), 1, 12), 16, 10).cast("long")
                return F.pmod(x + h, F.get(r, k).cast("long")).cast("int")

            return F.transform(own, shift)

        return _let(F.concat_ws("/", F.lit(key), t, i.cast("string"), F.array_join(other, ",")), one)

    def turn(acc: Column, i: Column) -> Column:
        even = i % 2 == 0
        return F.struct(
            F.when(even, shifted(acc.a, acc.b, acc.ra, acc.t, i)).otherwise(acc.a).alias("a"),
            F.when(even, acc.b).otherwise(shifted(acc.b, acc.a, acc.rb, acc.t, i)).alias("b"),
            acc.ra.alias("ra"),
            acc.rb.alias("rb"),
            acc.t.alias("t"),
        )

    def start(x: Column) -> Column:
        cut, n = F.floor((F.size(x.s) + 1) / 2).cast("int"), F.size(x.s)
        first, rest = (F.lit(1), cut), (cut + 1, n - cut)
        return F.struct(F.slice(x.s, *first).alias("a"), F.slice(x.s, *rest).alias("b"), F.slice(x.r, *first).alias("ra"), F.slice(x.r, *rest).alias("rb"), x.t.alias("t"))

    given = F.struct(symbols.alias("s"), radix.alias("r"), tweak.alias("t"))
    run = lambda x: F.aggregate(F.sequence(F.lit(0), F.lit(rounds - 1)), start(x), turn, lambda acc: F.concat(acc.a, acc.b))
    return _let(given, run)


def _luhn(digits: Column) -> Column:
    """Sum of the check, of digits from the last to the first."""
    doubled = F.transform(F.reverse(digits), lambda d, i: F.when(i % 2 == 0, d).when(d > 4, d * 2 - 9).otherwise(d * 2))
    return F.aggregate(doubled, F.lit(0), lambda s, x: s + x)


def _refill(value: Column, sign: str, new: Column) -> Column:
    """``value`` with its characters of the class ``sign`` replaced by the strings of ``new``."""

    def fill(given: Column) -> Column:
        def step(acc: Column, c: Column) -> Column:
            own = c.rlike(f"^{sign}$")
            return F.struct(F.concat(acc.out, F.when(own, F.get(given, acc.k)).otherwise(c)).alias("out"), (acc.k + own.cast("int")).alias("k"))

        return F.aggregate(_chars(value), F.struct(F.lit("").alias("out"), F.lit(0).alias("k")), step, lambda acc: acc.out)

    return _let(new, fill)


def _text(numbers: Column) -> Column:
    return F.transform(numbers, lambda x: x.cast("string"))


def _tens(numbers: Column) -> Column:
    return F.transform(numbers, lambda _: F.lit(10))


def _email(v: Column, key: str) -> Column:
    local = F.substring_index(v, "@", 1)

    def sign(c: Column) -> Column:
        base = F.when(c.between("0", "9"), 48).when(c.between("A", "Z"), 65).otherwise(97)
        return F.struct((F.ascii(c) - base).alias("x"), base.alias("b"), F.when(c.between("0", "9"), 10).otherwise(26).alias("r"))

    def made(signs: Column) -> Column:
        new = feistel(signs.x, signs.r, F.concat(F.lit("email"), F.array_join(signs.b, ",")), key)
        return _refill(local, "[A-Za-z0-9]", F.zip_with(new, signs.b, lambda x, b: F.char(x + b)))

    new = _let(F.transform(_chars(F.regexp_replace(local, "[^A-Za-z0-9]", "")), sign), made)
    return F.concat(new, F.substring(v, F.length(local) + 1, F.length(v)))


def _ip(v: Column, key: str) -> Column:
    def made(octets: Column) -> Column:
        new = feistel(octets, F.array(*[F.lit(256)] * 4), F.lit("ip"), key)
        return F.when(F.forall(octets, lambda x: x < 256), F.array_join(_text(new), ".")).otherwise(v)

    return _let(F.transform(F.split(v, r"\."), lambda x: x.cast("int")), made)


def _date(v: Column, key: str) -> Column:
    low, high = (F.lit(x).cast("date") for x in (CYCLE_FROM, CYCLE_TO))
    p, q = CYCLE_RADIX

    def read(parts: Column) -> Column:
        a, b, c = (F.get(parts, F.lit(i)) for i in range(3))
        day = lambda *x: F.try_to_date(F.concat_ws("-", *x), "yyyy-MM-dd")
        first = F.length(a) == 4
        # A date that can be read day first is; the two readings are permuted each by itself.
        form = F.when(first, 0).when(day(c, b, a).isNotNull(), 1).otherwise(2)
        return F.struct(form.alias("form"), F.when(first, day(a, b, c)).otherwise(F.coalesce(day(c, b, a), day(c, a, b))).alias("day"))

    def made(x: Column) -> Column:
        n = F.datediff(x.day, low)
        two = feistel(F.array(F.floor(n / q).cast("int"), (n % q).cast("int")), F.array(F.lit(p), F.lit(q)), F.lit("date"), key)
        new = _let(two, lambda t: F.date_add(low, (F.get(t, F.lit(0)) * q + F.get(t, F.lit(1))).cast("int")))
        sep = F.regexp_extract(v, "[./-]", 0)

        def put(day: Column) -> Column:
            y, m, d = (F.date_format(day, f) for f in ("yyyy", "MM", "dd"))
            row = lambda *parts: F.concat(parts[0], sep, parts[1], sep, parts[2])
            return F.when(x.form == 0, row(y, m, d)).when(x.form == 1, row(d, m, y)).otherwise(row(m, d, y))

        return F.when(x.day.between(low, high), _let(new, put)).otherwise(v)

    return _let(_let(F.split(v, "[./-]"), read), made)


def _ssn(v: Column, key: str) -> Column:
    def made(parts: Column) -> Column:
        area, group, serial = (F.get(parts, F.lit(i)) for i in range(3))
        valid = (area > 0) & (area != 666) & (area < 900) & (group > 0) & (serial > 0)
        symbols = F.array(F.when(area > 666, area - 2).otherwise(area - 1), group - 1, serial - 1)
        new = feistel(symbols, F.array(F.lit(898), F.lit(99), F.lit(9999)), F.lit("ssn"), key)

        def put(n: Column) -> Column:
            at = [F.get(n, F.lit(i)) for i in range(3)]
            digits = (F.when(at[0] >= 665, at[0] + 2).otherwise(at[0] + 1), 3), (at[1] + 1, 2), (at[2] + 1, 4)
            return F.concat_ws("-", *[F.lpad(x.cast("string"), w, "0") for x, w in digits])

        return F.when(valid, _let(new, put)).otherwise(v)

    return _let(F.transform(F.split(v, "-"), lambda x: x.cast("int")), made)


def _phone(v: Column, key: str) -> Column:
    # A country code stays: it is what follows the plus up to the first break, at most three digits.
    code = F.regexp_extract(v, r"^\+(?:1(?=\D|\d{10}$)|\d{1,3}(?=\D)|)", 0)
    n = F.length(F.regexp_replace(v, r"\D", ""))

    def made(rest: Column) -> Column:
        new = lambda d: feistel(d, _tens(d), F.concat(F.lit("phone"), F.size(d).cast("string")), key)
        return F.concat(code, _refill(rest, r"\d", _text(_let(_digits(F.regexp_replace(rest, r"\D", "")), new))))

    return F.when(n.between(8, 15), _let(F.substring(v, F.length(code) + 1, F.length(v)), made)).otherwise(v)


def _card(v: Column, key: str) -> Column:
    def made(digits: Column) -> Column:
        payload = lambda p: feistel(p, _tens(p), F.concat(F.lit("card"), F.size(p).cast("string")), key)
        checked = lambda n: F.concat(n, F.array(F.pmod(-_luhn(F.concat(n, F.array(F.lit(0)))), F.lit(10)).cast("int")))
        new = _let(_let(F.slice(digits, F.lit(1), F.size(digits) - 1), payload), checked)
        return F.when(_luhn(digits) % 10 == 0, _refill(v, r"\d", _text(new))).otherwise(v)

    return _let(_digits(F.regexp_replace(v, r"\D", "")), made)


_MAKE = {"email": _email, "ip": _ip, "date": _date, "ssn": _ssn, "phone": _phone, "card": _card}
_KIND = {"email": "@", "ip": r"^\d{1,3}(\.\d{1,3}){3}$", "date": r"^(\d{4}[./-]\d{2}[./-]\d{2}|\d{2}[./-]\d{2}[./-]\d{4})$", "ssn": r"^\d{3}-\d{2}-\d{4}$", "phone": r"^[+(]|^\d{3}-\d{3}-\d{4}$"}


def pseudonym(value: Column, key: str) -> Column:
    """What stands for one matched value: itself if it is not valid."""
    out = None
    for kind, form in _KIND.items():
        new = _MAKE[kind](value, key)
        out = F.when(value.rlike(form), new) if out is None else out.when(value.rlike(form), new)
    return out.otherwise(_card(value, key))


def pseudonymise(docs: DataFrame, key: str, column: str = "text", count: str | None = None) -> DataFrame:
    """``docs`` with every valid value in ``column`` replaced; ``count`` names a column for how many,
    for which one that has this name already gives way."""
    text = F.col(escaped(column))
    a, b = free_name(docs, "p_found"), free_name(docs, "p_new")
    found = F.when(text.rlike("[0-9@]"), F.regexp_extract_all(text, F.lit(PATTERN), 0))
    df = docs.select("*", F.coalesce(found, F.array().cast("array<string>")).alias(a))
    df = df.select("*", F.transform(a, lambda v: pseudonym(v, key)).alias(b))
    gaps = F.split(text, PATTERN, -1)
    whole = F.array_join(F.zip_with(gaps, F.col(b), lambda g, v: F.concat(g, F.coalesce(v, F.lit("")))), "")
    new = F.when(F.size(a) > 0, whole).otherwise(text)
    changed = F.size(F.filter(F.zip_with(a, b, lambda x, y: x != y), lambda x: x)).cast("long")
    stay = [c for c in docs.columns if count is None or c.lower() != count.lower()]
    cols = [new.alias(c) if c == column else F.col(escaped(c)) for c in stay]
    return df.select(*cols, *([changed.alias(count)] if count else []))
