import random

import numpy as np
import xxhash

from tallystream.llm import simhash
from tallystream.llm.components import connected_components


def brute_print(text):
    words = text.encode().lower().split() if text else []
    if not words:
        return 0
    hs = [xxhash.xxh64_intdigest(b" ".join(words[i : i + 3]), 42) for i in range(max(1, len(words) - 2))]
    return sum(1 << b for b in range(64) if 2 * sum(h >> b & 1 for h in hs) > len(hs))


def brute_components(prints):
    root = list(range(len(prints)))

    def find(i):
        while root[i] != i:
            i = root[i]
        return i

    for i in range(len(prints)):
        for j in range(i):
            if (prints[i] ^ prints[j]).bit_count() <= 3:
                a, b = find(i), find(j)
                root[max(a, b)] = min(a, b)
    return [find(i) for i in range(len(prints))]


def test_fingerprint_of_text():
    for t in (None, "", " \t\n", "One", "a b", "A b C", "the same words the same words again", "é Ü x y z " * 40):
        assert simhash.simhash(t.encode() if t else None) == brute_print(t)


def test_links_match_brute_force_with_hot_tiles(spark):
    rng = random.Random(5)
    centre = rng.getrandbits(64)
    prints = {0, centre}
    while len(prints) < 700:  # one dense group, one chain, and noise
        x = centre
        for _ in range(rng.choice([1, 2, 3, 5, 9])):
            x ^= 1 << rng.randrange(64)
        prints.add(x)
    prints |= {rng.getrandbits(64) for _ in range(300)}
    prints = sorted(prints)
    signed = [(int(np.uint64(p).view(np.int64)),) for p in prints]
    df = spark.createDataFrame(signed, "fp long")
    want = {}
    for p, r in zip(prints, brute_components(prints), strict=True):
        want.setdefault(r, set()).add(p)
    want = {frozenset(s) for s in want.values() if len(s) > 1}
    for tile in (40, 2048):
        pairs = simhash.links(df, tile=tile)
        assert pairs.count() < 40 * len(prints)
        got = {}
        for node, root in connected_components(pairs).collect():
            got.setdefault(root, set()).add(node % (1 << 64))
        assert {frozenset(s) for s in got.values()} == want


def test_documents_with_nulls_ties_and_odd_columns(spark):
    base = "some words that make a text long enough to be near itself when one word is changed at the end of it"
    rows = [(5, base), (3, base), (3, base), (None, base), (9, None), (8, ""), (7, " \n"), (6, "quite other words here")]
    df = spark.createDataFrame([(i, t, "x", 1) for i, t in rows], "doc_id long, text string, fp string, key int")
    got = sorted(((r.doc_id, r.component_id) for r in simhash.near_duplicates(df).collect()), key=str)
    assert got == sorted([(5, 3), (3, 3), (3, 3), (None, 3), (9, 7), (8, 7), (7, 7), (6, 6)], key=str)
    assert simhash.near_duplicates(df.limit(0)).count() == 0


def test_hot_fingerprints_and_components_give_the_same(spark, monkeypatch):
    rng = random.Random(6)
    words = [str(rng.randrange(10**6)) for _ in range(300)]
    texts = []
    for _ in range(60):  # near copies of one text, some of them exact
        own = list(words)
        own[rng.randrange(4)] = "x"
        texts.append(" ".join(own))
    texts += [" ".join(str(rng.randrange(10**6)) for _ in range(30)) for _ in range(20)]
    df = spark.createDataFrame([(i, t) for i, t in enumerate(texts)], "doc_id long, text string")
    run = lambda: sorted(tuple(r) for r in simhash.near_duplicates(df).collect())
    cold = run()
    for hot in (0, 5):
        monkeypatch.setattr(simhash, "HOT", hot)
        assert run() == cold
    prints = [brute_print(t) for t in texts]
    assert [r[-1] for r in cold] == brute_components(prints) and len(set(brute_components(prints))) < 80


def test_components_of_a_long_chain(spark):
    n = 200
    edges = spark.createDataFrame([(i, i + 1) for i in range(n)] + [(500, 500), (None, 3)], "u long, v long")
    got = connected_components(edges).collect()
    assert len(got) == n + 1 and {r.root for r in got} == {0}


def test_one_row_of_each_group_stays(spark):
    base = "some words that make a text long enough to be near itself when one word is changed at the end of it"
    rows = [(5, base), (3, base), (3, base), (None, base), (None, "alone " * 3), (None, "alone " * 3), (9, None), (8, ""), (6, "quite other words here")]
    df = spark.createDataFrame([(i, t, "x") for i, t in rows], "doc_id long, text string, S_did string")
    out = simhash.one_of_each(df)
    assert out.columns == df.columns
    assert sorted([(r.doc_id, r.text) for r in out.collect()], key=str) == sorted([(3, base), (None, "alone " * 3), (8, ""), (6, "quite other words here")], key=str)
    assert simhash.one_of_each(df.limit(0)).count() == 0


def test_tile_pairs_of_far_population_counts_are_skipped(monkeypatch):
    rng = random.Random(7)
    near = [sum(1 << b for b in rng.sample(range(64), k)) for k in [4] * 64 + [30] * 64 + [60] * 64]
    compared = []

    class Counting:
        def __getattr__(self, name):
            return getattr(np, name)

        def bitwise_count(self, x):
            compared.append(x.shape) if x.ndim == 2 else None
            return np.bitwise_count(x)

    monkeypatch.setattr(simhash, "np", Counting())
    found = simhash._grid(np.array(near, np.uint64), None, 3, step=64)
    assert compared == [(64, 64)] * 3  # of six pairs of tiles
    got = {frozenset((int(a), int(b))) for x, y in found for a, b in zip(x, y, strict=True)}
    assert got == {frozenset((a, b)) for i, a in enumerate(near) for b in near[:i] if (a ^ b).bit_count() <= 3}


def test_small_units_skip_tiles_of_far_population_counts(monkeypatch):
    rng = random.Random(8)
    fp = [sum(1 << b for b in rng.sample(range(64), k)) for k in [4] * 9 + [6] * 9 + [30] * 9 + [60] * 9]
    fp += [x ^ 1 << rng.randrange(64) for x in fp]
    unit = [rng.randrange(3) for _ in fp]
    for side in ([-1] * len(fp), [rng.randrange(2) for _ in fp]):
        compared = []

        class Counting:
            def __getattr__(self, name):
                return getattr(np, name)

            def bitwise_count(self, x, to=compared):
                to.append(len(x))
                return np.bitwise_count(x)

        monkeypatch.setattr(simhash, "np", Counting())
        found = simhash._near(np.array(unit), np.array(side), np.array(fp, np.uint64), 3)
        monkeypatch.undo()
        got = sorted(tuple(sorted((int(a), int(b)))) for x, y in found for a, b in zip(x, y, strict=True))
        pairs = [(i, j) for i in range(len(fp)) for j in range(i) if unit[i] == unit[j]]
        met = [(i, j) for i, j in pairs if side[i] < 0 or side[i] != side[j]]
        assert got == sorted(tuple(sorted((fp[i], fp[j]))) for i, j in met if (fp[i] ^ fp[j]).bit_count() <= 3)
        assert sum(compared[1:]) == sum(abs(fp[i].bit_count() - fp[j].bit_count()) <= 3 for i, j in pairs) < len(pairs)
