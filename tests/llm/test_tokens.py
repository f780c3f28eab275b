"""Byte-level BPE against the reference libraries, and token counts."""

import random

from zoneroute import _tokenizer_assets as P
import pytest
import tiktoken
from tokenizers import Tokenizer

from zoneroute.llm import bpe_prefix, token_counts

TEXTS = ["", None, "Hello world", "  two  spaces\n\n\nend ", "don't I'll 12345", "über çélà ñandú", "日本語のテキスト", "a" * 3000, "<|endoftext|> x", "\t\r\n mixed space", "x " * 500 + "y", "🙂🙃 emoji"]


@pytest.fixture(scope="module")
def codec():
    return bpe_prefix.codec(*bpe_prefix.public_vocabulary())


@pytest.fixture(scope="module")
def reference(codec):
    return tiktoken.Encoding("own", pat_str=P.PATTERN, mergeable_ranks=codec.vocabulary.ranks, special_tokens={})


def test_encode_equals_library(spark, codec, reference):
    df = spark.createDataFrame([(i, t, "extra") for i, t in enumerate(TEXTS)], "doc_id long, text string, ids_of string")
    path, pattern = bpe_prefix.public_vocabulary()
    rows = bpe_prefix.decode(bpe_prefix.encode(df, path, pattern), path, pattern).collect()
    for r in rows:
        ids = memoryview(bytes(r["ids"])).cast("I").tolist()
        assert ids == reference.encode_ordinary(r["text"] or "")
        assert bytes(r["decoded"]).decode() == (r["text"] or "")


def test_random_pieces_appends_and_edits(codec, reference):
    rng = random.Random(7)
    tokens = list(codec.vocabulary.ranks)
    for _ in range(200):
        data = b"".join(rng.choice(tokens) for _ in range(rng.randint(1, 4)))
        assert bpe_prefix.PrefixTable(codec.vocabulary, data).tokens() == reference._core_bpe.encode_single_piece(data)
    for _ in range(60):
        data = bytes(rng.choice(b"abcdeth ") for _ in range(80))
        table = bpe_prefix.PrefixTable(codec.vocabulary, data[:40])
        table.append(data[40:])
        assert table.last == bpe_prefix.PrefixTable(codec.vocabulary, data).last
        a = rng.randint(0, 70)
        new = bytes(rng.choice(b"abcdeth ") for _ in range(rng.randint(0, 4)))
        table.edit(a, a + 3, new)
        assert table.last == bpe_prefix.PrefixTable(codec.vocabulary, data[:a] + new + data[a + 3 :]).last


def test_counts_equal_library(spark):
    path = str(P.path("byte_bpe_50k.json"))
    tokenizer = Tokenizer.from_file(path)
    texts = TEXTS + ["word and more words, " * 4000, "\n".join("line %d  with  gaps" % i for i in range(3000))]
    df = spark.createDataFrame([(i, t, 5) for i, t in enumerate(texts)], "doc_id long, text string, n_tokens int")
    got = {r["doc_id"]: r["n_tokens"] for r in token_counts.count_tokens(df, path).collect()}
    for i, t in enumerate(texts):
        assert got[i] == len(tokenizer.encode(t or "", add_special_tokens=False))
    assert token_counts.count_tokens(df.limit(0), path).count() == 0
    piece = str(P.path("piece_bpe_32k.model"))
    assert token_counts.count_tokens(df.limit(3), piece).count() == 3


def test_safe_parts_add_up():
    text = "ab cd  ef\n" * 5000
    parts = token_counts.safe_parts(text, 100)
    assert "".join(parts) == text and len(parts) > 100
