import datetime
import hashlib
import random
import re

from pyspark.sql import functions as F

from tallystream.llm import pseudonyms as p


def luhn(d):
    return sum(int(c) if i % 2 == 0 else sum(divmod(2 * int(c), 10)) for i, c in enumerate(reversed(d))) % 10 == 0


def run(spark, texts, key="k"):
    df = spark.createDataFrame([(i, t, "x") for i, t in enumerate(texts)], "doc_id long, text string, p_new string")
    return [r.text for r in p.pseudonymise(df, key).orderBy("doc_id").collect()]


def test_feistel_is_a_permutation(spark):
    for radix in ([7, 11], [5], [3, 4, 5]):
        rows = [[]]
        for r in radix:
            rows = [[*x, i] for x in rows for i in range(r)]
        df = spark.createDataFrame([(x,) for x in rows], "s array<int>")
        new = [tuple(r[0]) for r in df.select(p.feistel(F.col("s"), F.array(*map(F.lit, radix)), F.lit("t"), "k")).collect()]
        assert len(set(new)) == len(rows) and all(0 <= v < r for x in new for v, r in zip(x, radix, strict=True))


def test_every_form_keeps_its_form_and_changes(spark):
    valid = ["ann.lee42@mail.example.com", "10.20.30.255", "2024-02-29", "31.12.1999", "12/31/1999", "123-45-6789", "+1 (017) 555-7713", "+442071234567", "(212) 555-0123", "4111111111111111", "4111 1111 1111 1111", "3782 822463 10005"]
    new = run(spark, [f"at {v}, then {v}!!" for v in valid])
    for v, t in zip(valid, new, strict=True):
        a, b = re.fullmatch(r"at (.*), then (.*)!!", t).groups()
        assert a == b != v, (v, t)
        shape = lambda s: re.sub("[a-z]", "a", re.sub("[A-Z]", "A", re.sub(r"\d", "9", s)))
        if v != "10.20.30.255":
            assert shape(a) == shape(v), (v, a)
    assert luhn(new[9][3:19]) and new[9][3:19] == new[10][3:22].replace(" ", "")
    datetime.date.fromisoformat(new[2][3:13])
    assert new[0].count("@mail.example.com") == 2 and new[6].startswith("at +1 (")


def test_dates_and_ids_stay_distinct(spark):
    days = [(datetime.date(1999, 1, 1) + datetime.timedelta(days=i)).isoformat() for i in range(800)]
    got = run(spark, days)
    assert len(set(got)) == 800 and [datetime.date.fromisoformat(x) for x in got]
    ssn = [f"{a:03d}-01-0001" for a in range(1, 900) if a != 666]
    got = run(spark, ssn)
    assert len(set(got)) == len(ssn) and all(re.fullmatch(r"(?!000|666|9)\d{3}-(?!00)\d\d-(?!0000)\d{4}", x) for x in got)


def test_what_is_not_valid_stays(spark):
    texts = [None, "", "no value", "4111111111111112", "300.1.1.1", "1.2.3.4.5", "2023-02-30", "000-12-3456", "x4111111111111111", "a@b", "v1.2.3", "9233a8ecf7c5b09fe5949719b6b82bc439e9329b", "tel 12-34", "99/99/2020", "1700-01-01"]
    assert run(spark, texts) == texts


def test_many_values_long_texts_and_keys(spark):
    rng = random.Random(3)
    value = lambda: rng.choice(["a.b@c.de", "8.8.8.8", "2001/05/06", "4242424242424242"])
    text = " ".join(rng.choice(["word", "é", "12", value()]) for _ in range(2000))
    a, b, c = run(spark, [text, text, text + "."])
    assert a == b and c[:-1] == a and len(run(spark, [text], "other")[0].split(" ")) == 2000
    assert not re.search("a.b@c.de|8.8.8.8|2001/05/06|4242424242424242", a)
    assert run(spark, [text], "other")[0] != a
    assert [x for x in a.split(" ") if x in ("word", "é", "12")] == [x for x in text.split(" ") if x in ("word", "é", "12")]
    df = spark.createDataFrame([], "doc_id long, text string")
    assert p.pseudonymise(df, "k", count="n").count() == 0


def brute_feistel(symbols, radix, tweak, key):
    cut = (len(symbols) + 1) // 2
    half, base = [list(symbols[:cut]), list(symbols[cut:])], [radix[:cut], radix[cut:]]
    for i in range(p.ROUNDS):
        seed = "/".join([key, tweak, str(i), ",".join(map(str, half[1 - i % 2]))])
        shift = lambda k: int(hashlib.sha256(f"{seed}/{k}".encode()).hexdigest()[:12], 16)  # noqa: B023, E731
        half[i % 2] = [(x + shift(k)) % base[i % 2][k] for k, x in enumerate(half[i % 2])]
    return half[0] + half[1]


def brute_fill(value, wanted, new):
    new = iter(new)
    return "".join(next(new) if re.fullmatch(wanted, c) else c for c in value)


def brute_value(kind, v, key):
    digits = [int(c) for c in v if c in "0123456789"]
    if kind == "email":
        local, rest = v[: v.index("@")], v[v.index("@") :]
        base = [48 if c.isdigit() else 65 if c.isupper() else 97 for c in local if re.match("[A-Za-z0-9]", c)]
        symbols = [ord(c) - b for c, b in zip(re.sub("[^A-Za-z0-9]", "", local), base, strict=True)]
        new = brute_feistel(symbols, [10 if b == 48 else 26 for b in base], "email" + ",".join(map(str, base)), key)
        return brute_fill(local, "[A-Za-z0-9]", [chr(x + b) for x, b in zip(new, base, strict=True)]) + rest
    if kind == "ip":
        octets = [int(x) for x in v.split(".")]
        return ".".join(map(str, brute_feistel(octets, [256] * 4, "ip", key))) if max(octets) < 256 else v
    if kind == "date":
        a, b, c = re.split("[./-]", v)
        sep = re.search("[./-]", v)[0]
        for order in (["ymd"] if len(a) == 4 else ["dmy", "mdy"]):
            part = dict(zip(order, (a, b, c), strict=True))
            try:
                day = datetime.date(*(int(part[k]) for k in "ymd"))
            except ValueError:
                continue
            first, last = (datetime.date.fromisoformat(x) for x in (p.CYCLE_FROM, p.CYCLE_TO))
            if not first <= day <= last:
                return v
            hi, lo = brute_feistel(list(divmod((day - first).days, p.CYCLE_RADIX[1])), list(p.CYCLE_RADIX), "date", key)
            day = first + datetime.timedelta(days=hi * p.CYCLE_RADIX[1] + lo)
            return sep.join({"y": f"{day.year:04d}", "m": f"{day.month:02d}", "d": f"{day.day:02d}"}[k] for k in order)
        return v
    if kind == "ssn":
        area, group, serial = map(int, v.split("-"))
        if not (0 < area < 900 and area != 666 and group and serial):
            return v
        areas = [x for x in range(1, 900) if x != 666]
        a, g, s = brute_feistel([areas.index(area), group - 1, serial - 1], [898, 99, 9999], "ssn", key)
        return f"{areas[a]:03d}-{g + 1:02d}-{s + 1:04d}"
    if kind == "phone":
        if not 8 <= len(digits) <= 15:
            return v
        code = re.match(r"\+(?:1(?=\D|\d{10}$)|\d{1,3}(?=\D)|)", v)
        code = code[0] if code else ""
        own = [int(c) for c in v[len(code) :] if c.isdigit()]
        return code + brute_fill(v[len(code) :], r"\d", map(str, brute_feistel(own, [10] * len(own), f"phone{len(own)}", key)))
    if not luhn("".join(map(str, digits))):
        return v
    new = brute_feistel(digits[:-1], [10] * (len(digits) - 1), f"card{len(digits) - 1}", key)
    check = next(c for c in range(10) if luhn("".join(map(str, [*new, c]))))
    return brute_fill(v, r"\d", map(str, [*new, check]))


def brute_pseudonyms(text, key):
    """One left-to-right pass with one alternative for each form, and how many values changed."""
    if text is None:
        return None, 0
    # Groups of the forms' names come before those that the forms refer back to.
    forms = "|".join(f"(?P<{k}>{f})" for k, f in p.FORMS.items())
    for old, now in ((r"\1", r"\4"), (r"\2", r"\5"), (r"\3", r"\9")):
        forms = forms.replace(old, now)
    n = 0

    def new(m):
        nonlocal n
        kind = next(k for k in p.FORMS if m[k] is not None)
        out = brute_value(kind, m[0], key)
        n += out != m[0]
        return out

    return re.sub(forms, new, text, flags=re.ASCII), n


def test_pseudonyms_match_a_second_implementation(spark):
    rng = random.Random(12)
    d = lambda n: "".join(rng.choice("0123456789") for _ in range(n))

    def card(n):
        body = d(n - 1)
        return body + next(c for c in "0123456789" if luhn(body + c))

    makers = [
        lambda: "".join(rng.choice("abXY09._+-") for _ in range(rng.randrange(1, 9))) + "q@ex-ample.co",
        lambda: ".".join(str(rng.randrange(300)) for _ in range(4)),
        lambda: rng.choice("./-").join([str(rng.randrange(1780, 2220)), f"{rng.randrange(14):02d}", f"{rng.randrange(33):02d}"]),
        lambda: rng.choice("./-").join([f"{rng.randrange(33):02d}", f"{rng.randrange(33):02d}", str(rng.randrange(1780, 2220))]),
        lambda: f"{rng.randrange(1000):03d}-{rng.randrange(100):02d}-{rng.randrange(10000):04d}",
        lambda: rng.choice([f"+1 ({d(3)}) {d(3)}-{d(4)}", f"+{d(11)}", f"+44 {d(4)} {d(6)}", f"({d(3)}) {d(3)}-{d(4)}", f"{d(3)}-{d(3)}-{d(4)}", f"+1{d(10)}", f"+{d(2)}-{d(4)}-{d(4)}"]),
        lambda: card(rng.randrange(13, 20)),
        lambda: re.sub(r"(\d{4})(?=\d)", r"\1 ", card(16)),
        lambda: d(rng.randrange(1, 20)),
        lambda: rng.choice(["word", "é😀", "\n", "\x00", "", "a@b", "v1.2.3"]),
    ]
    texts = [None, "", "no value"] + [rng.choice(["", " ", ", ", "x"]).join(rng.choice(makers)() for _ in range(rng.randrange(1, 12))) for _ in range(250)]
    df = spark.createDataFrame([(i, t, 5) for i, t in enumerate(texts)], "doc_id long, text string, N int")
    out = p.pseudonymise(df, "k", count="n")
    assert out.columns == ["doc_id", "text", "n"]
    got = [(r.text, r.n) for r in out.orderBy("doc_id").collect()]
    want = [brute_pseudonyms(t, "k") for t in texts]
    assert sum(n for _, n in want) > 300
    for t, g, w in zip(texts, got, want, strict=True):
        assert g == w, (t, g, w)
