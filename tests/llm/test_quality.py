import random
import re
from collections import Counter

from tallystream.llm import quality as q

WORD = re.compile(r"[^\x20\x09-\x0D]+")


def brute_base(text):
    text = text or ""
    w = WORD.findall(text)
    lines = [x for x in text.split("\n") if WORD.search(x)]
    wins = [tuple(w[i : i + 8]) for i in range(len(w) - 7)]
    many = Counter(wins)
    hit = {j for i, x in enumerate(wins) if many[x] > 1 for j in range(i, i + 8)}
    return len(w), sum(map(len, w)), sum(c in "#*$%&|<>" for c in text), len(lines) - len(set(lines)), len(hit)


def brute(docs, line_docs, share):
    texts = {(s, t) for _, t, s in docs}
    norm = lambda x: " ".join(WORD.findall(x)).lower()
    often = Counter()
    hosts = Counter()
    for s, t in texts:
        own = {norm(x) for x in (t or "").split("\n") if WORD.search(x)}
        hosts[s] += bool(own)
        often.update((s, x) for x in own)
    out = []
    for i, t, s in docs:
        n, chars, sym, dup, rep = brute_base(t)
        bad = n < 20 or 100 * rep > 30 * n
        gone = sum(len(WORD.findall(x)) for x in (t or "").split("\n") if WORD.search(x) and often[s, norm(x)] > max(line_docs, share * hosts[s]))
        left = n - gone
        out.append((i, n, chars, sym, dup, rep, bad, not bad and not (gone and (left < 20 or left < 0.3 * n))))
    return sorted(out, key=str)


def corpus():
    rng = random.Random(8)
    vocab = ["a", "Bb", "é", "#x", "|", "c&d", "\x00", "😀", "<p>", "w1", "w2", "w3", "w4"]
    common = ["Home | About us | Contact and more of the same words here", "all rights reserved by the owner of this page and its friends"]
    docs = []
    for i in range(150):
        lines = [" ".join(rng.choice(vocab) + str(rng.randrange(40)) for _ in range(rng.randrange(12))) for _ in range(rng.randrange(9))]
        lines += [rng.choice(common).upper() if rng.random() < 0.3 else rng.choice(common) for _ in range(rng.randrange(3))]
        if rng.random() < 0.3:
            lines += lines[: rng.randrange(4)] * 2
        rng.shuffle(lines)
        docs.append((i, rng.choice(["\n", "\n\n", " \t\n"]).join(lines), rng.choice(["h1", "h1", "h2", None])))
    docs += [(None, docs[0][1], "h1"), (200, None, "h1"), (201, "", None), (7, docs[7][1], docs[7][2]), (7, docs[7][1], docs[7][2]), (300, "same words again and again here now " * 900, "h2")]
    return docs


def test_measures_and_verdicts_match_brute_force(spark):
    docs = corpus()
    df = spark.createDataFrame([(a, b, c, 1) for a, b, c in docs], "doc_id long, text string, source string, q_lines int")
    rows = q.judged(df, line_docs=4, line_share=0.06).collect()
    got = sorted([(r.doc_id, r.n_words, r.word_chars, r.n_symbols, r.n_dup_lines, r.n_repeat_words, r.base_failed, r.kept) for r in rows], key=str)
    want = brute(docs, 4, 0.06)
    assert got == want
    assert len({x[-1] for x in want}) == 2 and any(not x[-1] and not x[-2] for x in want)
    assert q.judged(df.limit(0)).count() == 0


def test_clean_takes_lines_out(spark):
    rng = random.Random(9)
    body = lambda: " ".join(str(rng.randrange(10**6)) for _ in range(30))
    docs = [(i, f"Common line  here\n{body()}\n\ncommon LINE here", "h", 0) for i in range(30)] + [(99, body(), "h", 5), (98, "short", "h", 5)]
    out = q.clean(spark.createDataFrame(docs, "doc_id long, text string, source string, n_chars long")).collect()
    assert len(out) == 31 and not any("ommon" in r.text for r in out)
    assert all(r.n_chars == len(r.text) for r in out if r.doc_id != 99)
    assert {r.n_chars for r in out if r.doc_id == 99} == {5}


def test_a_line_in_one_of_a_hundred_texts_of_a_hot_host_goes(spark):
    body = "concat_ws(' ', transform(sequence(1, 25), x -> concat('w', id, 'x', x)))"
    line = "case when id % 100 = 0 then 'read more about us here\n' when id % 200 = 1 then 'seen less often\n' else '' end"
    docs = spark.range(21_000).selectExpr("id AS doc_id", f"concat({line}, {body}) AS text", "'hot' AS source")
    rows = q.judged(docs).where("n_words_left < n_words").collect()
    assert sorted(r.doc_id for r in rows) == list(range(0, 21_000, 100)) and all(r.n_words_left == 25 for r in rows)
    assert q.judged(docs.where("doc_id < 19000")).where("n_words_left < n_words").count() == 0
