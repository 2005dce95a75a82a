import random
import re

from tallystream.llm import secrets as s


def brute(text):
    out = []
    keyword = re.compile(r"""(password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", re.I | re.A)
    for i, (kind, p, group, least) in enumerate((("assign", keyword, 2, 6), ("access", re.compile(r"AKIA[A-Z0-9]+"), 0, 20), ("hex", re.compile(r"[0-9a-f]+"), 0, 24))):
        out += [(m.start(), i, kind, m.end()) for m in p.finditer(text or "") if len(m[group]) >= least]
    return sorted(out)


def rows(df):
    return sorted(((r.path, [tuple(x) for x in r.spans]) for r in df.collect()), key=str)


def texts():
    rng = random.Random(3)
    bits = ["password", "PassWd", "toKen", "api_key", "APIKEY", "=", ":", " ", '"', "'", "abc", "abcdef", "AKIA", "X9" * 8, "0a1b2c" * 4, "dead", "é", "\n", ".", "token=token", "secret"]
    return ["".join(rng.choice(bits) for _ in range(rng.randrange(30))) for _ in range(120)]


def test_base_spans_match_brute_force(spark):
    docs = list(enumerate(texts())) + [(None, "password=abcdef"), (3, None), (4, ""), (4, "")]
    df = spark.createDataFrame([(a, b, "x") for a, b in docs], "doc_id long, text string, blob string")
    h = s.versions(df)
    got = s.findings(h, s.scan(h, rules=s.BASE), s.BASE)
    assert rows(got) == sorted(((a, brute(b)) for a, b in docs), key=str)
    assert s.findings(h.limit(0), s.scan(h.limit(0))).count() == 0


def test_only_unseen_pairs_are_scanned(spark):
    first = s.versions(spark.createDataFrame([(1, "password=abcdef"), (2, "same"), (3, "same")], "doc_id long, text string"))
    ledger = s.scan(first, s.empty_ledger(first), s.BASE)
    assert ledger.count() == 2 * len(s.BASE)
    second = first.unionByName(s.versions(spark.createDataFrame([(1, "token: ghijkl")], "doc_id long, text string")))
    more = s.scan(second, ledger, s.BASE)
    assert more.count() == len(s.BASE)
    newer = (*s.BASE[:2], s.Rule("hex", "[0-9a-f]{9,}", version=2))
    assert s.scan(second, ledger.unionByName(more), newer).select("rule").distinct().count() == 1
    assert s.scan(second, ledger.unionByName(more), s.BASE).count() == 0
    got = rows(s.findings(second, ledger.unionByName(more), s.BASE))
    assert [len(x) for _, x in got] == [1, 1, 0, 0]


def test_added_kinds():
    by = {r.kind: r for r in s.MORE}
    assert by["jwt"].spans("x eyJhbGciOiJI.eyJzdWIiOiIx.c2lnbmF0dXJl y") == [(2, 40)]
    assert len(by["pem"].spans("-----BEGIN RSA PRIVATE KEY-----\nMIIE\n-----END RSA PRIVATE KEY-----")) == 1
    assert by["bearer"].spans("Bearer short") == []


def test_private_keys_of_any_length_and_with_headers():
    rule = next(r for r in s.RULES if r.kind == "pem")
    head, tail = "-----BEGIN RSA PRIVATE KEY-----\n", "\n-----END RSA PRIVATE KEY-----"
    long = head + "Proc-Type: 4,ENCRYPTED\nDEK-Info: AES-128-CBC,0A1B\n\n" + "QUJD\n" * 60_000 + tail
    assert rule.spans("x " + long + " y") == [(2, 2 + len(long))]
    assert rule.spans(head + "QUJD\n" + long) == [(len(head) + 5, len(head) + 5 + len(long))]
    assert rule.spans((head + "QUJD ") * 2000) == []
