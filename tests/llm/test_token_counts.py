import random

import pytest

from focusmatch.llm.q_token_counts import op2_token_counts
from focusmatch.llm.q_token_files import tokenizer_file
from focusmatch.llm.token_counts import SPACE, PieceCounter, load_pieces, token_counts


def library(pieces, byte_fallback=True):
    """The same vocabulary in the tokenizers library, whose Viterbi sets the rules."""
    from tokenizers import Tokenizer, models

    return Tokenizer(models.Unigram(pieces, 0, byte_fallback))


@pytest.fixture(scope="module")
def pieces():
    return load_pieces(tokenizer_file("piece_bpe_32k.model"))


def marked(text):
    return SPACE + text.replace(" ", SPACE) if text else ""


def test_query_equals_library(spark, pieces):
    sf = "/root/testdata/sf0.001"
    ref = library(pieces)
    docs = {r.doc_id: r.text for r in spark.read.parquet(f"{sf}/documents.parquet").collect()}
    got = {r.doc_id: r.n_tokens for r in op2_token_counts(spark, sf).collect()}
    assert got == {i: len(ref.encode(marked(t)).ids) for i, t in docs.items()}


def test_odd_texts_equal_library(pieces):
    ref, own = library(pieces), PieceCounter(pieces)
    rnd = random.Random(6)
    texts = ["", " ", "   ", "a  b", " a ", "日本語 テキスト", "\U0001f600\U0001f601 x", "\t\n", "é" * 50, "x" * 3000, "▁a▁▁b", "\x00\x01 z"]
    texts += ["".join(rnd.choice("ab ct  heé日ß\n") for _ in range(rnd.randrange(60))) for _ in range(400)]
    for text in texts:
        assert own.count(text)[0] == len(ref.encode(marked(text)).ids), repr(text)


def test_ties_and_unknowns_on_small_vocabularies():
    rnd = random.Random(3)
    for trial in range(60):
        letters = "abc"
        words = {"".join(rnd.choice(letters) for _ in range(rnd.randint(1, 4))) for _ in range(rnd.randint(1, 9))}
        vocabulary = [("<unk>", 0.0)] + [(w, float(-rnd.randint(1, 3))) for w in sorted(words)]
        ref, own = library(vocabulary, False), PieceCounter(vocabulary, byte_fallback=False)
        for _ in range(40):
            word = "".join(rnd.choice(letters) for _ in range(rnd.randint(1, 12)))
            assert own.word(word)[0] == len(ref.encode(word).ids), (vocabulary, word)


def test_nulls_and_empty(spark):
    docs = spark.createDataFrame([(1, None, 7), (None, "a b", 7), (2, "", 7), (2, "", 7)], "doc_id long, text string, n_tokens int")
    got = token_counts(docs, tokenizer_file("piece_bpe_32k.model")).collect()
    assert sorted(r.n_tokens for r in got)[:3] == [0, 0, 0] and len(got) == 4
    assert token_counts(docs.limit(0), tokenizer_file("piece_bpe_32k.model")).collect() == []
