import random

from privmargins import _tokenizer_assets
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st
from tokenizers import Tokenizer

from privmargins.llm.bpe import LONG_WORD, Merges, WordCodec, encode_decode
from privmargins.llm.common import read_table
from privmargins.llm.tokens import ByteCounter, token_counts

BYTES, WORDS = _tokenizer_assets.path("byte_bpe_50k.json"), _tokenizer_assets.path("word_bpe_49k.json")
ODD = [
    "", "  a  b", "a\n\n b \t c", "it's we'll don't DON'T 's's", "x<|endoftext|>y <|startoftext|> z", "a" * 21, "İΣΑΣ ΟΔΟΣ ñ é é ́x",
    "<|ENDOFTEXT|> <|EndOfText|>x<|endoftext|>", "\x1c a\x1d\x1eb \x85 \xa0x y　z", "漢字かな 🎉🎉 १२३ ½ ² Ⅷ", "a" * 5000 + "bc" * 900, "  ", "\n", "a \n", "foo  bar\n\n\n   baz", "'", " 'sfoo 'Sfoo\n's", "﻿bom",
]


@pytest.fixture(scope="module")
def library():
    return Tokenizer.from_file(BYTES), Tokenizer.from_file(WORDS)


@pytest.fixture(scope="module")
def ours():
    return ByteCounter(BYTES), WordCodec(WORDS)


def same(texts, library, ours):
    assert ours[0].count(texts) == [len(e.ids) for e in library[0].encode_batch(texts, add_special_tokens=False)]
    ids = [e.ids for e in library[1].encode_batch(texts, add_special_tokens=False)]
    got = ours[1].encode(texts)
    assert [g[1] for g in got] == [" ".join(map(str, i)) for i in ids]
    assert [g[2] for g in got] == [library[1].decode(i, skip_special_tokens=False) for i in ids]
    assert [g[0] for g in got] == [len(i) for i in ids]


def test_odd_texts(library, ours):
    same(ODD, library, ours)


def test_random_mixtures(library, ours):
    rng = random.Random(5)
    pool = "ab 's\n\t  éßΣ漢1²<|>'́\xa0\x1c "
    same(["".join(rng.choice(pool) for _ in range(rng.randint(0, 40))) for _ in range(1500)], library, ours)


@settings(max_examples=150, deadline=None)
@given(st.lists(st.text(st.characters(exclude_categories=["Cs", "Cn"]), max_size=30), max_size=4))
def test_any_text(library, ours, texts):
    same(texts, library, ours)


def test_rounds_agree_with_heap():
    merges, rng = Merges(BYTES), random.Random(3)
    words = ["".join(rng.choice("abcdehilnorst ") for _ in range(rng.randint(1, 60))).encode() for _ in range(300)]
    assert merges.encode_words(words) == [merges._by_heap(w) for w in words]
    assert merges.count_words([*words, b"", b"xy" * LONG_WORD]) == [len(i) for i in merges.encode_words([*words, b"", b"xy" * LONG_WORD])]


def test_whole_table(spark, tiny_dir, library):
    docs = read_table(spark, tiny_dir, "documents")
    texts = {r["doc_id"]: r["text"] for r in docs.select("doc_id", "text").collect()}
    for r in token_counts(docs, BYTES).collect():
        n = len(library[0].encode(texts[r["doc_id"]], add_special_tokens=False).ids)
        assert (r["n_tokens"], r["n_bytes"], r["over_limit"]) == (n, len(texts[r["doc_id"]].encode()), n > 512)
    for r in encode_decode(docs, WORDS, keep_ids=True).collect():
        ids = library[1].encode(texts[r["doc_id"]], add_special_tokens=False).ids
        assert r["ids"] == " ".join(map(str, ids)) and r["decoded"] == library[1].decode(ids, skip_special_tokens=False)


def test_edge_tables(spark):
    schema = "doc_id bigint, text string, n_tokens string, ids string"
    docs = spark.createDataFrame([(1, None, "x", "y"), (None, "a b", None, None), (2, "", "", ""), (2, "", "", "")], schema)
    got = {(r["doc_id"], r["n_tokens"]) for r in token_counts(docs, BYTES).collect()}
    assert got == {(1, 0), (None, 2), (2, 0)}
    assert encode_decode(docs, WORDS).count() == 4
    assert token_counts(docs.limit(0), BYTES).count() == 0 and encode_decode(docs.limit(0), WORDS).count() == 0
