import random

import numpy as np
import pytest

from tallystream.llm import repeats as r


def brute(docs, length=50):
    first = {}
    rows = [(r.LAST if i is None else i, (t or "").encode()) for i, t in docs]
    for i, t in rows:
        for p in range(len(t) - length + 1):
            w = t[p : p + length]
            first[w] = min(first.get(w, i), i)
    out = []
    for (i, _), (d, t) in zip(docs, rows, strict=True):
        gone = np.zeros(len(t) + 1, bool)
        for p in range(len(t) - length + 1):
            if first[t[p : p + length]] < d:
                gone[p : p + length] = True
        kept = bytes(b for b, g in zip(t, gone) if not g)
        runs = int(((gone[1:] == 0) & gone[:-1]).sum())
        out.append((i, kept, runs))
    return sorted(out, key=str)


def test_transform_and_merge_find_repeats():
    rng = random.Random(2)
    strings = ["".join(rng.choice("ab\0") for _ in range(rng.randrange(40))).encode() for _ in range(60)]
    for depth in (3, 8):
        want = {}
        for i, s in enumerate(strings):
            for p in range(len(s) - depth + 1):
                want.setdefault(s[p : p + depth], []).append((i, p))
        want = sorted(sorted(v) for v in want.values() if len(v) > 1)
        for size in (1, 7, 60):
            shards = [r.Transform(strings[k : k + size], depth) for k in range(0, len(strings), size)]
            rows, block, sharing = r.merged(shards, depth, prefixes=True)
            at = [(k * size + int(s), int(o)) for k, t in enumerate(shards) for s, o in zip(t.string, t.offset)]
            got = {}
            for row, b in zip(rows.tolist(), block.tolist()):
                got.setdefault(b, []).append(at[row])
            assert sorted(sorted(v) for v in got.values()) == want
            assert len(sharing) <= depth and sharing == sorted(sharing, reverse=True)


def test_fragments_cover_every_window_once():
    rng = random.Random(4)
    texts = [bytes(rng.choice(b"abc ") for _ in range(rng.randrange(300))) for _ in range(20)] + [b"a" * 200, b""]
    end = np.cumsum([len(t) for t in texts])
    start = end - np.array([len(t) for t in texts])
    h, text, at, n = r.fragments(b"".join(texts), start, end)
    seen = [(int(t), int(a) - int(start[t]) + k) for t, a, m in zip(text, at, n) for k in range(m)]
    assert seen == [(i, p) for i, t in enumerate(texts) for p in range(len(t) - 49)]
    anchor = {}
    for x, t, a, m in zip(h, text, at, n):
        for k in range(m):
            w = b"".join(texts)[a + k : a + k + 50]
            assert anchor.setdefault(w, x) == x


@pytest.mark.parametrize("split", [3, 4096])
def test_documents_match_brute_force(spark, split):
    rng = random.Random(split)
    passages = ["".join(rng.choice("abcdefgh é") for _ in range(rng.choice([45, 50, 51, 70, 160]))) for _ in range(8)]
    docs = []
    for i in range(90):
        parts = [rng.choice(passages) if rng.random() < 0.5 else "".join(rng.choice("abcdefgh é") for _ in range(rng.randrange(90))) for _ in range(rng.randrange(6))]
        docs.append((i, "".join(parts)))
    rng.shuffle(docs)
    docs += [(200, docs[3][1]), (200, docs[3][1]), (201, docs[3][1][:-1] + "x"), (None, docs[5][1]), (202, None), (203, ""), (204, "z" * 500), (205, "z" * 49), (206, "z" * 50), (7, passages[4] + "twin id")]
    df = spark.createDataFrame([(a, b, "x") for a, b in docs], "doc_id long, text string, th string")
    got = sorted(((x.doc_id, bytes(x.kept), len(x.removed)) for x in r.deduplicated(df, split).collect()), key=str)
    assert got == brute(docs)
    assert r.deduplicated(df.limit(0)).count() == 0
