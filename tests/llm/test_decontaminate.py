import random
import re

import pytest

from tallystream.llm import decontaminate as d

PATTERN = re.compile(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+")


def split(text):
    lower = re.sub("[A-Z]", lambda m: m[0].lower(), text or "")
    return PATTERN.findall(lower)


def brute(docs, bench, window):
    wins = {}
    for item, text in bench:
        w = split(text)
        for i in range(max(1, len(w) - window + 1) if w else 0):
            wins.setdefault(tuple(w[i : i + window]), set()).add("" if item is None else str(item))
    out = []
    for doc, text in docs:
        w, hit, items = split(text), set(), set()
        for n in {len(x) for x in wins}:
            for i in range(len(w) - n + 1):
                if (k := tuple(w[i : i + n])) in wins:
                    hit |= set(range(i, i + n))
                    items |= wins[k]
        out.append((doc, len(w), len(hit), len(items), ",".join(sorted(items)), bool(hit) and 20 * len(hit) >= len(w)))
    return sorted(out, key=str)


@pytest.mark.parametrize("window,block", [(4, 1 << 20), (3, 60)])
def test_hits_match_brute_force(spark, window, block):
    rng = random.Random(window)
    vocab = ["a", "B", "c9", "é", "Ünder", "x-y", "d", "e", "f", "g"]

    def text(n):
        return "".join(rng.choice(vocab) + rng.choice([" ", ", ", "\n", "\x00"]) for _ in range(n))

    bench = [(i, text(rng.choice([1, 2, 3, 5, 9]))) for i in range(8)] + [(None, text(6)), (90, None), (91, ""), (92, "--")]
    bench.append(bench[0])
    docs = [(i, text(rng.randrange(120))) for i in range(40)] + [(7, "a b"), (7, "a b"), (None, text(30)), (50, None), (51, "")]
    docs.append((60, text(300) + bench[8][1] * 40))
    df = spark.createDataFrame([(a, b, 1) for a, b in docs], "doc_id long, text string, N_HIT int")
    got, (n, hit, items) = d.hits(df, spark.createDataFrame(bench, "item_id long, text string"), window, block)
    rows = got.withColumn("bad", d.contaminated(n, hit)).collect()
    assert sorted([(r.doc_id, r[n], r[hit], len(r[items]), ",".join(r[items]), r.bad) for r in rows], key=str) == brute(docs, bench, window)


def test_longest_matches(spark):
    docs = spark.createDataFrame([(1, "x x one two three four five y one two three z")], "doc_id long, text string")
    bench = spark.createDataFrame([(5, "zero one two three four five six"), (6, "y one")], "item_id long, text string")
    got = sorted(tuple(r) for r in d.matches(docs, bench, window=3).collect())
    assert got == [(1, "5", 2, 1, 5), (1, "5", 8, 1, 3), (1, "6", 7, 0, 2)]


def test_empty_tables(spark):
    docs = spark.createDataFrame([(1, "a b c")], "doc_id long, text string")
    bench = spark.createDataFrame([(1, "a b")], "item_id long, text string")
    assert d.hits(docs.limit(0), bench)[0].count() == 0
    assert d.hits(docs, bench.limit(0))[0].first()[3] == 0
    assert d.clean(docs, bench).count() == 0


