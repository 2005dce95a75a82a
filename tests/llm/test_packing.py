import random
import zlib

import numpy as np
from tallystream import _tokenizer_assets
import pytest
from tokenizers import Tokenizer

from tallystream.llm import packing

PATH = _tokenizer_assets.path("word_bpe_49k.json")


def brute_best_fit(lengths, capacity):
    room = []
    for need in sorted(lengths, reverse=True):
        fits = [(r, i) for i, r in enumerate(room) if r >= need]
        if fits:
            room[min(fits)[1]] -= need
        else:
            room.append(capacity - need)
    return sorted(room)


@pytest.mark.parametrize("capacity", [10, 16, 17])
def test_best_fit_decreasing_matches_brute_force(capacity):
    rng = random.Random(capacity)
    for n in (0, 1, 2, 50, 300):
        lengths = [rng.randint(1, capacity) for _ in range(n)]
        seq, offset = packing.best_fit_decreasing(np.array(lengths, np.int64), capacity)
        used = {}
        for s, o, x in sorted(zip(seq.tolist(), offset.tolist(), lengths)):
            assert used.get(s, 0) == o
            used[s] = o + x
        assert sorted(capacity - u for u in used.values()) == brute_best_fit(lengths, capacity)


def test_ids_of_words_are_ids_of_text():
    t = Tokenizer.from_file(PATH)
    rng = random.Random(1)
    bits = ["Word", "word's", "don't", "é", "İx", "é", "́", "12a", "a b", "\x1c", "…!", "<|endoftext|>", "x<|startoftext|>y", " ", "\n", "\t", "\x85", "　", "\x0b", "😀", "#$%", "ΑΣ", "ﬁ", "\x00"]
    texts = ["".join(rng.choice(bits) for _ in range(rng.randrange(60))) for _ in range(300)] + ["", " "]
    plain = "".join(packing._LETTERS)
    texts += [" ".join("".join(rng.choice(plain) for _ in range(rng.randint(1, 9))) + rng.choice(["", ".", "!!", "'s", ",;"]) for _ in range(200)) for _ in range(20)]
    ids = packing.WordIds(PATH)
    for text, got in zip(texts, ids.of([x.encode().split() for x in texts]), strict=True):
        assert np.frombuffer(got, "<u4").tolist() == t.encode(text, add_special_tokens=False).ids, repr(text)


def test_packed_documents(spark):
    t = Tokenizer.from_file(PATH)
    rng = random.Random(2)
    docs = [(i, " ".join(rng.choice(["alpha", "beta", "gamma!", "x"]) for _ in range(rng.randrange(90)))) for i in range(60)]
    docs += [(None, "null id"), (100, None), (101, ""), (102, "long " * 400), (5, docs[5][1])]
    df = spark.createDataFrame([(a, b, 1) for a, b in docs], "doc_id long, text string, piece_ int")
    rows = packing.packed(df, PATH, capacity=64, group=25).collect()
    ids = {}
    for i, text in docs:
        ids[i] = t.encode(text or "", add_special_tokens=False).ids + [0]
    assert sum(r.length for r in rows) == sum(len(ids[i]) for i, _ in docs)
    used = {}
    for r in sorted(rows, key=lambda r: (r.sequence_id, r.offset)):
        part = ids[r.doc_id][r.start : r.start + r.length]
        assert len(part) == r.length and r.start == 64 * r.piece
        assert r.ids_crc32 == zlib.crc32(np.array(part, "<u4").tobytes())
        assert used.get(r.sequence_id, 0) == r.offset
        used[r.sequence_id] = r.offset + r.length
    assert max(used.values()) <= 64
    assert packing.packed(df.limit(0), PATH).count() == 0


def test_sequences_hold_the_ids(spark):
    df = spark.createDataFrame([(1, "a b c"), (2, "d"), (3, None)], "doc_id long, text string")
    got = packing.sequences(df, packing.packed(df, PATH, 8), PATH, 8).collect()
    assert sum(len(r.ids) for r in got) == 7 and sum(x == 0 for r in got for x in r.ids) == 3


def test_sequences_keep_null_and_repeated_ids(spark):
    t = Tokenizer.from_file(PATH)
    docs = [(None, "a b c"), (None, "a b c"), (None, "d"), (4, "one two three four five six seven"), (4, "one two three four five six seven"), (4, "other"), (5, None)]
    df = spark.createDataFrame(docs, "doc_id long, text string")
    got = packing.sequences(df, packing.packed(df, PATH, 8).cache(), PATH, 8).collect()
    want = sorted(x for _, text in docs for x in t.encode(text or "", add_special_tokens=False).ids + [0])
    assert sorted(x for r in got for x in r.ids) == want and all(len(r.ids) <= 8 for r in got)
