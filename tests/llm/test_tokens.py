"""SentencePiece merge rounds and Simple-8b token files against the public libraries."""

import hashlib
import random
import zlib

import numpy as np
import pytest

from peerjoin.llm import pieces, token_files
from peerjoin.llm.common import shared_path

ODD = [None, "", " ", "  a", "a  b ", "a\nb\t c", "\n", " ▁x ▁", "<s> </s> <unk>", "é😀\x00z", "a" * 5000, " " * 77 + "x", "aaaa aaaaa  aaaa", "ab" * 200, "日本語テスト 𝒳", "it's don't CAN'T", "<|endoftext|> a<|startoftext|>b", "a\x1cb\u2003c\u00a0d", "é ́x ΑΣ Σ", "İstanbul ½ 12"]


def documents(spark, texts):
    return spark.createDataFrame([(i, t, "x", 7) for i, t in enumerate(texts)], "doc_id long, text string, n_tokens string, ids int")


def random_texts(n, seed=3):
    r = random.Random(seed)
    return ["".join(r.choice(["ab", "th", "e", " ", "in", "\n", "▁", "1", "é", "日", "😀", "s", "er", "  "]) for _ in range(r.randint(0, 60))) for _ in range(n)]


@pytest.fixture(scope="module")
def library():
    import sentencepiece

    return sentencepiece.SentencePieceProcessor(model_file=pieces.default_model())


def test_ids_and_texts_equal_the_library(library):
    m = pieces.model(pieces.default_model())
    texts = [t or "" for t in ODD] + random_texts(1500) + ["".join(random.Random(i).choice("aeinth") for _ in range(150)) for i in range(200)]
    for t, ids in zip(texts, m.encode(texts)):
        assert ids.tolist() == library.encode(t), t
        assert m.decode(ids) == library.decode(ids.tolist())


def test_any_ids_decode_as_in_the_library(library):
    m = pieces.model(pieces.default_model())
    r = random.Random(5)
    for _ in range(2000):
        ids = [r.randrange(r.choice([300, 32000])) for _ in range(r.randint(0, 12))]
        assert m.decode(ids) == library.decode(ids)


def test_digests(spark, library):
    texts = ODD + random_texts(80)
    for row in pieces.token_digests(documents(spark, texts)).collect():
        ids = library.encode(texts[row["doc_id"]] or "")
        assert row["n_tokens"] == len(ids)
        assert row["ids_sha256"] == hashlib.sha256(",".join(map(str, ids)).encode()).hexdigest()
        assert row["decoded_sha256"] == hashlib.sha256(library.decode(ids).encode()).hexdigest()


def test_documents_go_there_and_back(spark):
    texts = ["one two", None, "a  b"]
    back = pieces.decode_documents(pieces.encode_documents(documents(spark, texts))).collect()
    assert {r["doc_id"]: r["text"] for r in back} == {0: "one two", 1: "", 2: "a  b"}
    assert pieces.token_digests(documents(spark, [])).count() == 0


def test_words_round_trip_with_escapes():
    r = np.random.default_rng(1)
    lists = [r.integers(0, 2 ** int(b), int(n), dtype=np.uint64) for b, n in zip(r.integers(0, 64, 120), r.integers(0, 700, 120))]
    lists += [np.zeros(1000, np.uint64), np.array([2**63 + 5, 1, 2**60, 2**60 - 1], np.uint64), np.zeros(0, np.uint64)]
    ids, ends = token_files.decode_payloads(token_files.encode_lists(lists))
    for a, b, x in zip(ends[:-1], ends[1:], lists):
        assert (ids[a:b] == x).all() and b - a == len(x)


def test_small_ids_pack_densely():
    payload = token_files.encode_lists([np.arange(128, dtype=np.uint64) % 2])[0]
    assert len(payload) <= 16 + 4 + 3 * 8


def test_word_by_word_equals_the_whole(spark):
    from tokenizers import Tokenizer

    ref = Tokenizer.from_file(token_files.default_tokenizer())
    texts = [t or "" for t in ODD] + random_texts(300)
    for mine, theirs in zip(token_files.tokenizer(token_files.default_tokenizer()).encode(texts), ref.encode_batch(texts, add_special_tokens=False)):
        assert mine.tolist() == theirs.ids


def test_files_in_document_order(spark):
    from tokenizers import Tokenizer

    texts = ODD + random_texts(50)
    docs = documents(spark, texts).repartition(5).unionByName(spark.createDataFrame([(None, "tail", "x", 1)], "doc_id long, text string, n_tokens string, ids int"))
    folder = shared_path(spark, "test-tokens")
    token_files.write_token_files(docs, folder, parts=3)
    stored = token_files.read_token_files(spark, folder)
    rows = sorted(token_files.token_checksums(stored).collect(), key=lambda r: r["start"])
    assert [r["doc_id"] for r in rows] == [None, *range(len(texts))]
    ref = Tokenizer.from_file(token_files.default_tokenizer())
    start = 0
    for r, t in zip(rows, ["tail", *texts]):
        ids = ref.encode(t or "", add_special_tokens=False).ids + [token_files.END_ID]
        assert (r["start"], r["n_tokens"], r["ids_crc32"]) == (start, len(ids), zlib.crc32(np.array(ids, "<u4").tobytes()))
        start += len(ids)
    assert {r["doc_id"]: len(r["ids"]) for r in token_files.token_lists(stored).collect()} == {r["doc_id"]: r["n_tokens"] for r in rows}


def test_empty_table_makes_empty_files(spark):
    folder = shared_path(spark, "test-none")
    token_files.write_token_files(documents(spark, []), folder)
    assert token_files.token_checksums(token_files.read_token_files(spark, folder)).count() == 0
