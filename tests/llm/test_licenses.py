import random

from tallystream.llm import licenses as m
from tallystream.llm.decontaminate import words


def brute(text, contained=0.8):
    """Templates that some stretch as long as themselves holds."""
    parts = words((text or "").encode())
    out = set()
    for name, t in m.TEMPLATES.items():
        own, n = m.shingles(words(t.encode())), len(words(t.encode()))
        for i in range(max(1, len(parts) - n + 1)):
            if len(own & m.shingles(parts[i : i + n])) >= contained * len(own):
                out.add(name)
                break
    return out


def test_bands_bound_the_misses():
    for s in (0.1, 0.26, 0.5):
        for rows in (1, 2):
            assert (1 - s**rows) ** m.bands(s, rows) <= m.MISS


def test_scan_finds_what_brute_force_finds(spark):
    rng = random.Random(6)
    filler = lambda n: " ".join(rng.choice(["alpha", "of", "the", "software", "licensed", "under", "mit", "x1"]) for _ in range(n))
    docs = []
    for i in range(120):
        body = [filler(rng.randrange(300))]
        for name in rng.sample(sorted(m.TEMPLATES), rng.randrange(3)):
            w = m.TEMPLATES[name].split()
            for _ in range(rng.choice([0, 0, 1, len(w) // 40, len(w) // 20])):
                w[rng.randrange(len(w))] = "changed"
            body += [" \n".join(w) if rng.random() < 0.5 else " ".join(w).upper(), filler(rng.randrange(200))]
        docs.append((i, "\n".join(body)))
    docs += [(None, m.TEMPLATES["isc-notice"]), (200, None), (201, ""), (202, "too short"), (3, docs[3][1])]
    df = spark.createDataFrame([(a, b, "x") for a, b in docs], "doc_id long, text string, license string")
    got = {}
    rows = m.scan(df).collect()
    for r in rows:
        assert r.containment >= 0.8
        got.setdefault(r.doc_id, set()).add(r.license)
    for i, t in docs:
        want = brute(t)
        assert want <= got.get(i, set()), i
        # A window is twice as long as its template: it may hold a little more.
        assert all(len(m.shingles(words(t.encode())) & m.shingles(words(m.TEMPLATES[n].encode()))) for n in got.get(i, ()))
    assert got[None] == {"isc-notice"} and not {200, 201, 202} & set(got)
    assert sum(r.doc_id == 3 for r in rows) == 2 * len(got.get(3, ()))
    assert m.scan(df.limit(0)).count() == 0
