import random

from tallystream import _tokenizer_assets
from test_decontaminate import brute as brute_hits
from test_quality import brute as brute_quality
from test_simhash import brute_components, brute_print
from tokenizers import Tokenizer

import corpus_pipeline
from tallystream.llm import pseudonyms
from tallystream.llm.common import PSEUDONYM_KEY


def fixture():
    rng = random.Random(11)
    vocab = ["word%d" % i for i in range(400)]
    text = lambda n: " ".join(rng.choice(vocab) for _ in range(n))
    bench = [(i, text(20)) for i in range(4)]
    docs = [(i, text(rng.randrange(5, 300)), "src%d" % (i % 3)) for i in range(60)]
    docs += [(100 + i, docs[i][1], "src9") for i in range(5)]
    docs += [(110 + i, docs[20 + i][1] + " tail", "src9") for i in range(5)]
    docs += [(120 + i, bench[i][1] + " " + text(30), "src0") for i in range(4)]
    docs += [(130, text(40) + " mail a.bc@de.fg or 4111111111111111 " + text(20), "src1"), (131, None, "src1"), (132, "", None), (133, text(6000), "src2")]
    return docs, bench


def test_stages_match_a_brute_force_version(spark, tmp_path):
    docs, bench = fixture()
    kinds = "doc_id long, text string, lang string, source string, n_chars long"
    spark.createDataFrame([(i, t, "en", s, len(t or "")) for i, t, s in docs], kinds).write.parquet(str(tmp_path / "documents.parquet"))
    spark.createDataFrame(bench, "item_id long, text string").write.parquet(str(tmp_path / "benchmark.parquet"))
    at = str(tmp_path)

    kept = {r[0] for r in brute_quality(docs, 20, 0.05) if r[-1]}
    left = sorted((i, t) for i, t, _ in docs if i in kept)
    root = brute_components([brute_print(t) for _, t in left])
    left = [x for k, x in enumerate(left) if root[k] == k]
    bad = {r[0] for r in brute_hits(left, bench, 13) if r[-1]}
    left = [x for x in left if x[0] not in bad]
    assert bad and len(left) < len(docs) - 15

    tables, now = {}, spark.read.parquet(f"{at}/documents.parquet")
    for name, stage in corpus_pipeline.STAGES:
        stage(spark, now, at).write.parquet(f"{at}/{name}")
        now = tables[name] = spark.read.parquet(f"{at}/{name}")
        if name != "pack":
            assert now.columns == ["doc_id", "text", "lang", "source", "n_chars"]
    assert {r.doc_id for r in tables["decontamination"].collect()} == {i for i, _ in left}
    clean = {r.doc_id: r.text for r in tables["pii"].collect()}
    plain = spark.createDataFrame(left, "doc_id long, text string")
    assert clean == {r.doc_id: r.text for r in pseudonyms.pseudonymise(plain, PSEUDONYM_KEY).collect()}
    assert "a.bc@de.fg" not in clean[130] and "4111111111111111" not in clean[130]
    tok = Tokenizer.from_file(_tokenizer_assets.path("word_bpe_49k.json"))
    want = {i: len(tok.encode(t, add_special_tokens=False).ids) + 1 for i, t in clean.items()}
    got, bins = {}, {}
    for r in tables["pack"].collect():
        got[r.doc_id] = got.get(r.doc_id, 0) + r.length
        bins[r.sequence_id] = bins.get(r.sequence_id, 0) + r.length
    assert got == want and max(bins.values()) <= 2048
    same = corpus_pipeline.run(spark, at).select("doc_id", "piece", "ids_crc32").collect()
    assert sorted(same) == sorted(tables["pack"].select("doc_id", "piece", "ids_crc32").collect())


def test_empty_table(spark, tmp_path):
    kinds = "doc_id long, text string, lang string, source string, n_chars long"
    spark.createDataFrame([], kinds).write.parquet(str(tmp_path / "documents.parquet"))
    spark.createDataFrame([], "item_id long, text string").write.parquet(str(tmp_path / "benchmark.parquet"))
    assert corpus_pipeline.run(spark, str(tmp_path)).count() == 0
