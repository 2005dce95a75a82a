import random

import numpy as np
from tallystream import _tokenizer_assets
import pytest
from tokenizers import Tokenizer

from tallystream.llm import token_counts as c

PATH = _tokenizer_assets.path("byte_bpe_50k.json")


def brute(tokens, sections, rule):
    out = [0.0] * (len(sections) + 1)
    for b, e in tokens:
        part = [max(0, min(e, y) - max(b, x)) for x, y in sections]
        none = e - b - sum(part)
        if rule == "start":
            k = [i for i, (x, y) in enumerate(sections) if x <= b < y]
            out[k[0] if k else -1] += 1
        elif rule == "share":
            for i, p in enumerate([*part, none]):
                out[i] += p / (e - b)
        else:
            best = max(part, default=0)
            out[part.index(best) if best and best >= none else -1] += 1
    return out


@pytest.mark.parametrize("rule", c.RULES)
def test_attribution_matches_brute_force(rule):
    rng = random.Random(rule)
    for _ in range(200):
        cuts = sorted(rng.sample(range(60), rng.randrange(2, 20)))
        tokens = list(zip(cuts, cuts[1:]))
        edges = sorted(rng.sample(range(62), 2 * rng.randrange(0, 6)))
        sections = list(zip(edges[::2], edges[1::2]))
        got = c.attribute(np.array(tokens).reshape(-1, 2), np.array(sections, np.int64).reshape(-1, 2), rule)
        assert np.allclose(got, brute(tokens, sections, rule)), (tokens, sections)


def test_spans_of_words_are_spans_of_text():
    t = Tokenizer.from_file(PATH)
    t.encode_special_tokens = True
    rng = random.Random(7)
    bits = ["word", "Don't", "é", "été", "😀", "12ab", "!!", "<|endoftext|>", "\u0301", "x.y", "ß", "\x1c", "\u00a0", "ＡＢ", "'s", "ab"]
    texts = ["", " ", "\n", "a", "a\nb c", " a", "a ", "a  b", "a\n\nb", "a\tb", "z" * 25000]
    for _ in range(400):
        sep = [" ", " ", " ", "\n"] if rng.random() < 0.7 else [" ", "\n", "\t", "  ", "\x85", "\u3000", "\r\n", " \n"]
        texts.append("".join(rng.choice(bits) + rng.choice(sep) for _ in range(rng.randrange(20))) + rng.choice(bits))
    for text, got in zip(texts, c.TokenSpans(PATH).of(texts), strict=True):
        assert [tuple(x) for x in got.tolist()] == t.encode(text, add_special_tokens=False).offsets, repr(text)


def test_lines_cover_the_text():
    for t in ("", "a", "a\n", "\n", "a\n\nb", "é\n😀\nx"):
        spans = c.lines(t)
        assert "".join(t[a:b] for a, b in spans) == t and spans[0][0] == 0


def test_counts_add_up_to_whole_documents(spark):
    t = Tokenizer.from_file(PATH)
    docs = [(1, "One line.\nAnother line\n\n\n  indented é 😀😀 words"), (2, None), (3, ""), (None, "null id\n"), (1, "again"), (4, "<|endoftext|>\n" + "long " * 5000)]
    df = spark.createDataFrame([(a, b, 1) for a, b in docs], "doc_id long, text string, section int")
    for rule in c.RULES:
        got = c.token_counts(df, PATH, rule=rule).groupBy("doc_id").sum("n_tokens").collect()
        t.encode_special_tokens = True
        want = {}
        for i, text in docs:
            want[i] = want.get(i, 0) + len(t.encode(text or "", add_special_tokens=False).ids)
        assert {r[0]: round(r[1], 6) for r in got} == want
    assert c.token_counts(df.limit(0), PATH).count() == 0
    with pytest.raises(ValueError):
        c.token_counts(df, PATH, rule="none")


def test_fields(spark):
    df = spark.createDataFrame([(1, "a b", "c d e"), (2, None, "x")], "doc_id long, title string, body string")
    got = {(r.doc_id, r.field): r.n_tokens for r in c.field_counts(df, ["title", "body"], PATH).collect()}
    assert got[1, "title"] == 2 and got[1, "body"] == 3 and got[1, None] == 1


def test_spans_from_bytes_are_taken_only_where_tokens_are_the_text():
    spans = c.TokenSpans(PATH)
    assert spans.bytes is not None
    for text in ("", "plain words\n\n and more", "é́ 😀😀 ＡＢ\x85ß", "<|endoftext|>", "\x00﻿￿" + "z" * 5000):
        assert spans.by_bytes(text).tolist() == [list(x) for x in spans.tokenizer.encode(text, add_special_tokens=False).offsets], repr(text)
    other = c.TokenSpans(_tokenizer_assets.path("word_bpe_49k.json"))
    texts = ["Some words, été", "  a\n\nb "]
    assert [x.tolist() for x in other.of(texts)] == [[list(y) for y in other.tokenizer.encode(t, add_special_tokens=False).offsets] for t in texts]
    added = Tokenizer.from_file(PATH)
    added.add_tokens(["été"])  # of three characters and five bytes
    assert c.token_bytes(added) is None
    spans.bytes = spans.bytes + 1  # what does not add up is encoded with offsets
    assert spans.by_bytes("some text") is None and [x.tolist() for x in spans.of(["some text"])] == [[[0, 4], [4, 9]]]
