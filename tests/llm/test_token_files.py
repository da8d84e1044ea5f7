import io
import zlib

import numpy as np
import pytest

from focusmatch.llm.q_token_files import op7_token_files, tokenizer_file
from focusmatch.llm.token_files import TokenFileReader, TokenFileWriter, read_token_files, write_token_files
from focusmatch.llm.tokens import RankEncoder, WordEndEncoder
from focusmatch.runtime import fresh_path

ODD = ["", "a", " a  b\n\nc ", "it's 'sS <|endoftext|> x", "é́ßİΣ\xa0\x85 \x1c日本", "x\x00y \x00", "z" * 5000, " " * 3000, "a\tb\r\n" * 50, "'s", "nb\xa0sp  !!", "WORD!! word, it's. x'. é, É., a1. ?! İ Á. ..."]


class Source(io.BytesIO):
    def size(self):
        return len(self.getvalue())


@pytest.mark.parametrize("kind", ["rank", "word"])
def test_encoders_equal_library(kind):
    e = WordEndEncoder(tokenizer_file("word_bpe_49k.json"), most=40) if kind == "word" else RankEncoder(tokenizer_file("byte_bpe_50k.json"), tokenizer_file("byte_bpe_50k.tiktoken"))
    texts = ODD + [f"a{chr(i)} {chr(i)}{chr(i + 1)}'{chr(i)} 1{chr(i)}\n" for i in range(0, 0x2100)]
    for text, x in zip(texts, e.tokenizer.encode_batch(texts, add_special_tokens=False)):
        assert e.encode(text.encode() if kind == "word" else text).tolist() == x.ids, repr(text)
    assert len(e.encode(None)) == 0


def test_file_round_trip():
    out = Source()
    rows = [(k if k % 7 else None, np.arange(n, dtype="<u4").tobytes()) for k, n in enumerate([0, 3, 0, 70_000, 5, 0, 1, 200_000, 0, 0])]
    w = TokenFileWriter(out, frame_bytes=1000)
    for row in rows:
        w.add(*row)
    w.close()
    r = TokenFileReader(out)
    assert list(r.documents()) == rows
    for k, (_, raw) in enumerate(rows):
        assert r.document(k).tobytes() == raw
    damaged = bytearray(out.getvalue())
    damaged[int(r.packed[1]) + 20] ^= 1
    with pytest.raises(Exception):
        list(TokenFileReader(Source(bytes(damaged))).documents())


def test_query_equals_library(spark):
    sf = "/root/testdata/sf0.001"
    got = op7_token_files(spark, sf).orderBy("doc_id").collect()
    e = WordEndEncoder(tokenizer_file("word_bpe_49k.json"))
    start = 0
    docs = spark.read.parquet(f"{sf}/documents.parquet").orderBy("doc_id").collect()
    assert len(got) == len(docs)
    for g, d in zip(got, docs):
        ids = e.tokenizer.encode(d.text, add_special_tokens=False).ids + [2]
        assert (g.doc_id, g.start, g.n_tokens, g.ids_crc32) == (d.doc_id, start, len(ids), zlib.crc32(np.asarray(ids, "<u4").tobytes()))
        start += len(ids)


def test_nulls_repeats_and_empty_table(spark):
    rows = [(5, "b", 1), (None, "n", 1), (2, None, 1), (2, "", 1), (5, "b", 1), (9, "w " * 9000, 1)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, ids int")
    for frame, n in ((docs, 6), (docs.limit(0), 0)):
        made = read_token_files(write_token_files(frame, tokenizer_file("word_bpe_49k.json"), fresh_path(spark, "t")))
        got = made.orderBy("start").collect()
        assert len(got) == n
        assert [g.doc_id for g in got] == [2, 2, 5, 5, 9, None][:n]
