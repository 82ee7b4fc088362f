import zlib

import numpy as np
from mdlseq import _tokenizer_assets
import pytest
import sentencepiece
from hypothesis import given, settings
from hypothesis import strategies as st
from tokenizers import Tokenizer

from mdlseq.llm import packing, tokens

ODD = ["", " ", "a", "a b", " a b ", "a  b   c", "x\ny", "x \n y", "tab\tend\t", "a b c", "a   b", "a  b", "<|endoftext|>", "x <|endoftext|> y  z", "▁a ▁ b", "日本 語 text", "don't we'll  I'm", "\x1c a\x1c b", "a" * 5000, "é è ü\r\n\r\nß", "<s> </s>", "1,000 3.14 %41"]
TEXT = st.text(alphabet=st.sampled_from(list(" \n\t\r  \x1c\x85▁aZ9é日'!.<|>")), max_size=40)


@pytest.fixture(scope="module")
def pieces():
    return sentencepiece.SentencePieceProcessor(model_file=_tokenizer_assets.path("piece_bpe_32k.model"))


@pytest.fixture(scope="module")
def byte_level():
    return Tokenizer.from_file(_tokenizer_assets.path("byte_bpe_50k.json"))


def test_cut_texts_count_as_whole_ones(pieces):
    counter = tokens.model(tokens.PieceCounter, "piece_bpe_32k.model")
    assert counter.cuts
    assert counter.count(ODD) == [len(pieces.encode(t)) for t in ODD]

    @settings(max_examples=400, deadline=None)
    @given(TEXT)
    def same(text):
        assert counter.count([text]) == [len(pieces.encode(text))]

    same()


def test_cut_texts_have_the_ids_of_whole_ones(byte_level):
    coder = tokens.model(tokens.ByteIds, "byte_bpe_50k.json")
    assert coder.ranks

    def ids(texts):
        return [np.frombuffer(x, dtype="<u4").tolist() for x in map(coder.ids, texts)]

    assert ids(ODD) == [byte_level.encode(t, add_special_tokens=False).ids for t in ODD]

    @settings(max_examples=400, deadline=None)
    @given(TEXT)
    def same(text):
        assert ids([text]) == [byte_level.encode(text, add_special_tokens=False).ids]

    same()


def test_full_cache_starts_anew(monkeypatch):
    monkeypatch.setattr(tokens, "KEPT", 3)
    counter = tokens.PieceCounter(_tokenizer_assets.path("piece_bpe_32k.model"))
    texts = ["one two three four", "five six seven", "one two eight"]
    assert counter.count(texts[:1]) + counter.count(texts[1:]) == counter.whole(texts)


def test_count_tokens(spark, pieces):
    docs = spark.createDataFrame([(1, "a b", 7), (1, "a b", 7), (None, None, 8), (3, "", 9), (4, "x " * 5000, 9)], "doc_id long, text string, n long")
    got = sorted(map(tuple, tokens.count_tokens(docs).drop("text", "n").collect()), key=repr)
    long = len(pieces.encode("x " * 5000))
    assert got == sorted([(1, 3, 2, False), (1, 3, 2, False), (None, 0, 0, False), (3, 0, 0, False), (4, 10000, long, long > 4096)], key=repr)
    assert tokens.count_tokens(docs.limit(0)).count() == 0


def test_packing_round_trip(spark, byte_level):
    rows = [(i, t) for i, t in enumerate(ODD)] + [(100, None), (101, "word " * 6000), (None, "no id"), (7, "x \n y"), (7, "x \n y")]
    out = packing.pack_powers_of_two(spark.createDataFrame(rows, "doc_id long, text string"), with_ids=True).collect()
    assert sorted(r.sequence_id for r in out) == list(range(len(out)))
    assert all(r.offset == 0 and r.length & (r.length - 1) == 0 and r.length <= 2048 for r in out)
    by_length = [r.length for r in sorted(out, key=lambda r: r.sequence_id)]
    assert by_length == sorted(by_length)
    assert all(r.ids_crc32 == zlib.crc32(np.array(r.ids, dtype="<u4").tobytes()) for r in out)
    whole = {}
    for r in sorted(out, key=lambda r: r.start):
        whole.setdefault((r.doc_id, r.doc_tokens), []).append(r)
    for i, t in rows:
        ids = [*byte_level.encode(t or "", add_special_tokens=False).ids, 1]
        parts = whole[i, len(ids)]
        copies = 3 if i == 7 else 1  # one of the odd texts is number 7 too
        assert [x for r in parts[::copies] for x in r.ids] == ids
        assert [r.start for r in parts[::copies]] == np.cumsum([0] + [r.length for r in parts[::copies]])[:-1].tolist()


def test_lengths():
    assert packing.lengths(2048 * 2 + 5) == [2048, 2048, 4, 1]
    assert packing.lengths(0) == []
    assert all(sum(packing.lengths(n, 16)) == n for n in range(100))
