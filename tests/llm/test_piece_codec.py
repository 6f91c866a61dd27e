import hashlib
import random

import pytest
import sentencepiece
from pyspark.sql import functions as F

from boundsketch.llm.piece_codec import PieceCodec, encode_decode
from boundsketch.llm.queries import piece_model_path


@pytest.fixture(scope="module")
def pair():
    with open(piece_model_path(), "rb") as f:
        return PieceCodec(f.read()), sentencepiece.SentencePieceProcessor(model_file=piece_model_path())


def texts():
    r = random.Random(1)
    parts = ["a", "b", "aa", " ", "  ", "\n", "\t", "▁", "é", "é", "中", "文", "😀", "\x00", "1", "23", "0000", "<s>", "</s>", "<0x0A>", "ing", "the", "tion", "‐", "़", "क", "ष", "�", "\r", "=", "====", "-----", "    "]
    return ["".join(r.choice(parts) for _ in range(r.randint(0, 60))) for _ in range(3000)] + ["a" * 5000, "=" * 3000, " " * 3000, "", " ", "\n", "  a"]


def test_same_ids_and_text_as_the_library(pair):
    codec, library = pair
    for t in texts():
        want = library.encode(t, add_bos=True, add_eos=True)
        assert list(codec.encode(t)) == want
        assert codec.decode(want) == library.decode(want)


def test_decoding_any_ids(pair):
    codec, library = pair
    r = random.Random(2)
    for _ in range(2000):
        ids = [r.choice([0, 1, 2, r.randint(3, 258), r.randint(128, 258), r.randint(259, 31999)]) for _ in range(r.randint(0, 12))]
        assert codec.decode(ids) == library.decode(ids)


def test_given_documents(spark, small, pair):
    _, library = pair
    docs = spark.read.parquet(f"{small}/documents.parquet")
    bodies = {r["doc_id"]: r["text"] for r in docs.collect()}
    for r in encode_decode(docs.select("doc_id", "text"), piece_model_path()).collect():
        want = library.encode(bodies[r["doc_id"]], add_bos=True, add_eos=True)
        assert r["token_ids"] == want and r["n_tokens"] == len(want)
        assert r["ids_sha256"] == hashlib.sha256(b"".join(i.to_bytes(4, "little") for i in want)).hexdigest()
        assert r["decoded_sha256"] == hashlib.sha256(library.decode(want).encode()).hexdigest()


def test_defined_cases(spark):
    df = spark.createDataFrame([(1, None, 3), (2, "", 4), (2, "", 4), (None, "x", 5)], "doc_id long, text string, n_tokens int")
    got = encode_decode(df, piece_model_path(), dropped=("text",))
    assert sorted(r["n_tokens"] for r in got.collect()) == [2, 2, 2, 3]
    assert encode_decode(df.limit(0), piece_model_path()).agg(F.count("*")).first()[0] == 0
