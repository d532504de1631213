import tracemalloc

import corpus_pipeline
import pyarrow as pa
import pytest
from grovespan.llm import bpe


def test_encoding_sends_no_text_back(spark):
    docs = spark.createDataFrame([(1, "one two", "en"), (2, None, "en"), (3, "", None), (4, "naïve 中文 <|endoftext|>", "zh")], "doc_id long, text string, lang string")
    out = corpus_pipeline.encoding(spark, docs, "")
    worker = out._jdf.queryExecution().analyzed().children().head()
    assert worker.nodeName() == "MapInArrow" and worker.output().size() == 4  # doc_id, lang, ids, whether the text comes back
    coder = bpe.coder(bpe.public_tokenizer())
    assert {r.doc_id: (r.lang, list(r.ids), r.n_tokens, r.round_trip) for r in out.collect()} == {
        r.doc_id: (r.lang, coder.encode(r.text or ""), len(coder.encode(r.text or "")), True) for r in docs.collect()
    }
    assert out.columns == ["doc_id", "lang", "ids", "n_tokens", "round_trip"] and dict(out.dtypes)["round_trip"] == "boolean"


def test_tables_of_a_worker_are_small():
    tracemalloc.start()
    try:
        coder = bpe.ByteBpe(bpe.public_tokenizer())
        assert tracemalloc.get_traced_memory()[0] < 20_000_000
    finally:
        tracemalloc.stop()
    assert coder.decode(coder.encode("some words")) == "some words"


def test_caches_are_bounded_and_change_no_result(monkeypatch):
    texts = [" ".join(f"wörd{k * j % 301}x" for k in range(50)) + " " + "y" * 200 for j in range(20)]
    want = [bpe.ByteBpe(bpe.public_tokenizer()).encode(t) for t in texts]
    monkeypatch.setattr(bpe, "CACHE_PIECES", 7)
    monkeypatch.setattr(bpe, "CACHE_PAIRS", 5)
    coder = bpe.ByteBpe(bpe.public_tokenizer())
    assert [coder.encode(t) for t in texts] == want
    for held, most in ((coder.cache, 7), (coder.fits_cache, 5)):
        assert 0 < len(held) <= most and len(held.old) <= most
    assert not any(len(p) > bpe.LONGEST_CACHED for p in [*coder.cache, *coder.cache.old])
    seen = []
    recent = bpe.Recent(lambda k: seen.append(k) or -k, 2)
    assert [recent[k] for k in (1, 2, 3, 1, 1, 4, 2)] == [-1, -2, -3, -1, -1, -4, -2] and seen == [1, 2, 3, 4, 2]


def test_long_texts_are_worked_in_small_parts(monkeypatch):
    monkeypatch.setattr(bpe, "PART_CHARS", 10)
    monkeypatch.setattr(bpe, "PART_TEXTS", 3)
    texts = pa.array(["x", "a" * 50, None, "", "b", "c", "d" * 8, "ee", "f"])
    assert list(bpe.parts_of(texts)) == [(0, ["x"]), (1, ["a" * 50]), (2, ["", "", "b"]), (5, ["c", "d" * 8]), (7, ["ee", "f"])]
    assert list(bpe.parts_of(texts.slice(2, 2))) == [(0, ["", ""])] and list(bpe.parts_of(texts.slice(0, 0))) == []


def test_whole_columns_decode_and_unknown_ids_raise():
    coder = bpe.ByteBpe(bpe.public_tokenizer())
    texts = ["", "naïve", "", "<|endoftext|>中", "x"]
    ids = coder.encoded(texts)
    assert ids.to_pylist() == [coder.encode(t) for t in texts] and coder.decoded(ids).to_pylist() == texts
    broken = [130]  # a byte that begins no character
    assert coder.decode(broken) == "�" and coder.decoded(pa.array([broken, coder.encode("x"), []], type=pa.list_(pa.int32()))).to_pylist() == ["�", "x", ""]
    for bad in (-1, 10**9):
        with pytest.raises((KeyError, IndexError)):
            coder.decode([bad])
