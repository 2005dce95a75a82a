"""The queries themselves, with their digest columns, on small tables."""

import hashlib
import zlib

import numpy as np
from tallystream import _tokenizer_assets
from test_packing import PATH
from test_repeats import brute as brute_repeats
from test_secrets import brute as brute_secrets
from test_secrets import texts
from test_simhash import brute_components, brute_print
from tokenizers import Tokenizer

from tallystream.llm import queries


def tables(spark, tmp_path, docs):
    rows = [(i, t, "en", "s%d" % (k % 3), len(t or "")) for k, (i, t) in enumerate(docs)]
    spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long").write.parquet(str(tmp_path / "documents.parquet"))
    spark.createDataFrame([(1, "alpha beta gamma")], "item_id long, text string").write.parquet(str(tmp_path / "benchmark.parquet"))
    return str(tmp_path)


def test_digests(spark, tmp_path):
    shared = "a passage of more than fifty bytes that several documents have in common, word for word"
    docs = list(enumerate(texts()[:40])) + [(100 + i, f"{i} {shared} {i * 7}") for i in range(5)] + [(200, None), (201, ""), (202, "words " * 3000)]
    docs += [(203, 'token = "7c72db563d7f6e50cec00950f7bab1f2223b6afd" and token = "7c72db563d7f6e50cec00950f7bab1f2223b6afd"')]
    d = tables(spark, tmp_path, docs)
    by = dict(docs)

    for r in queries.QUERIES["op9_secrets"](spark, d).collect():
        b = brute_secrets(by[r.doc_id])
        base = ",".join(f"{k}:{s}:{e}" for s, _, k, e in b)
        assert r.base_sha256 == hashlib.sha256(base.encode()).hexdigest()
        assert (r.n_assign, r.n_access, r.n_hex) == tuple(sum(x[1] == k for x in b) for k in range(3))
        assert set(base.split(",")) - {""} <= set(r.spans.split(","))

    want = {i: kept for i, kept, _ in brute_repeats(docs)}
    for r in queries.QUERIES["op2_repeats"](spark, d).collect():
        size = len((by[r.doc_id] or "").encode())
        assert (r.n_bytes, r.n_removed) == (size, size - len(want[r.doc_id]))
        assert r.kept_sha256 == hashlib.sha256(want[r.doc_id]).hexdigest()

    prints = [brute_print(t) for _, t in docs]
    root = brute_components(prints)
    low = {}
    for k, (i, _) in enumerate(docs):
        low[root[k]] = min(low.get(root[k], i), i)
    got = {r.doc_id: (r.fingerprint, r.component_id) for r in queries.QUERIES["op1_simhash"](spark, d).collect()}
    assert got == {i: (f"{prints[k]:016x}", low[root[k]]) for k, (i, _) in enumerate(docs)}

    tok = Tokenizer.from_file(PATH)
    for r in queries.QUERIES["op7_packing"](spark, d).collect():
        ids = tok.encode(by[r.doc_id] or "", add_special_tokens=False).ids + [0]
        part = ids[r.start : r.start + r.length]
        assert r.ids_crc32 == zlib.crc32(np.array(part, "<u4").tobytes()) and len(part) == r.length <= 2048

    rows = queries.QUERIES["op4_resharding"](spark, d).collect()
    assert sorted(r.doc_id for r in rows) == sorted(by) and {r.law for r in rows} == {"bytes"} and all(0 <= r.shard < 40 for r in rows)
    for r in rows:
        raw = (by[r.doc_id] or "").encode()
        assert (r["size"], r.text_crc32, r.grown_shard) == (len(raw) + 16, zlib.crc32(raw), None)

    counts = queries.QUERIES["op5_token_counts"](spark, d).groupBy("doc_id").sum("n_tokens").collect()
    bytes_ = Tokenizer.from_file(_tokenizer_assets.path("byte_bpe_50k.json"))
    bytes_.encode_special_tokens = True
    assert {r[0]: r[1] for r in counts} == {i: len(bytes_.encode(t or "", add_special_tokens=False).ids) for i, t in docs}

    assert queries.QUERIES["op8_pseudonyms"](spark, d).count() == queries.QUERIES["op10_decontamination"](spark, d).count() == len(docs)
    assert queries.QUERIES["op3_licenses"](spark, d).count() == 0
