import hashlib
import random
import struct

from hypothesis import given, settings, strategies as st
from tokenizers import Tokenizer, models, normalizers

from driftindex.llm import bpe, token_counts

REFERENCE = Tokenizer.from_file(bpe.default_tokenizer_path())
OWN = bpe.WordBPE(open(bpe.default_tokenizer_path(), "rb").read())
PIECES = token_counts.read_pieces(open(token_counts.default_vocabulary_path(), "rb").read())
UNIGRAM = Tokenizer(models.Unigram(PIECES, 0, True))
UNIGRAM.normalizer = normalizers.Sequence([normalizers.Prepend("▁"), normalizers.Replace(" ", "▁")])
COUNTER = token_counts.UnigramCounter(PIECES)
ALPHABET = "abcdefghij thein'srelvmd0123 !?.,\n\t\x1c\x85\xa0ΣσςİÀéßñ漢字かな😀٣½ǅ▁<unk>"


@settings(max_examples=300, deadline=None)
@given(st.text(alphabet=ALPHABET, max_size=40))
def test_bpe_equals_the_library(text):
    assert OWN.encode(text) == REFERENCE.encode(text, add_special_tokens=False).ids


@settings(max_examples=300, deadline=None)
@given(st.text(alphabet=ALPHABET, max_size=40))
def test_unigram_counts_equal_the_library(text):
    assert COUNTER.text(text)[0] == len(UNIGRAM.encode(text, add_special_tokens=False).ids)


def test_special_strings_and_decoding():
    text = "A<|endoftext|>b <|startoftext|><|endoftext|>"
    ids = REFERENCE.encode(text, add_special_tokens=False).ids
    assert OWN.encode(text) == ids
    assert OWN.decode(ids) == REFERENCE.decode(ids, skip_special_tokens=False)


def test_words_that_become_special_strings_by_lower_case_are_words():
    for text in ("<|ENDOFTEXT|>", "a <|StartOfText|> b", "<|EndOfText|><|endoftext|> <|STARTOFTEXT|>x<|startoftext|>", "<|endoftext", "<|endoftext|"):
        ids = REFERENCE.encode(text, add_special_tokens=False).ids
        assert OWN.encode(text) == ids
        assert OWN.decode(ids) == REFERENCE.decode(ids, skip_special_tokens=False)


def test_special_strings_in_documents(frame):
    texts = ["<|ENDOFTEXT|> a <|endoftext|>", "b <|Startoftext|>", "<|startoftext|>"]
    got = {r.doc_id: r for r in bpe.encode_documents(frame(list(enumerate(texts))), keep=True).collect()}
    for i, text in enumerate(texts):
        ids = REFERENCE.encode(text, add_special_tokens=False).ids
        assert got[i].ids == ids and got[i].decoded == REFERENCE.decode(ids, skip_special_tokens=False)


def test_trie_walk_shares_prefixes():
    words = ["a", "an", "and", "andes", "anderson", "b", "banana", "bananas"]
    ids = OWN.encode_pieces([w.encode() for w in words])
    assert {w: ids[w.encode()] for w in words} == {w: REFERENCE.encode(w, add_special_tokens=False).ids for w in words}


def test_encode_documents_edge_rows(frame):
    long = "word " * 60_000
    rows = [(1, None, 5), (2, "", 5), (3, "Hello there", 5), (3, "Hello there", 5), (None, "x", 5), (4, long, 5)]
    got = bpe.encode_documents(frame(rows, "doc_id long, text string, n_tokens int"), keep=True).collect()
    assert len(got) == len(rows)
    for r in got:
        if r.n_tokens == 0:
            assert r.ids_sha256 == hashlib.sha256(b"").hexdigest() == r.decoded_sha256
    by = {r.doc_id: r for r in got}
    ids = REFERENCE.encode("Hello there", add_special_tokens=False).ids
    assert by[3].ids == ids and by[3].decoded == REFERENCE.decode(ids, skip_special_tokens=False)
    assert by[3].ids_sha256 == hashlib.sha256(struct.pack(f"<{len(ids)}I", *ids)).hexdigest()
    assert by[4].n_tokens == len(REFERENCE.encode(long, add_special_tokens=False).ids)


def test_decode_ids(spark):
    df = spark.createDataFrame([(OWN.encode("some words"),), (None,)], "ids array<int>")
    assert sorted(str(r.decoded) for r in bpe.decode_ids(df).collect()) == ["None", "some</w> words</w>"]


def test_empty_tables(frame):
    empty = frame([])
    assert bpe.encode_documents(empty).count() == 0
    assert token_counts.count_tokens(empty).count() == 0


def test_count_tokens_on_a_table(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    texts = {r.doc_id: r.text for r in docs.collect()}
    for r in token_counts.op4_token_counts(spark, sf).collect():
        assert r.n_tokens == len(UNIGRAM.encode(texts[r.doc_id], add_special_tokens=False).ids)


def test_bpe_on_a_table(spark, sf):
    texts = {r.doc_id: r.text for r in spark.read.parquet(f"{sf}/documents.parquet").collect()}
    for r in bpe.op2_bpe(spark, sf).collect():
        ids = REFERENCE.encode(texts[r.doc_id], add_special_tokens=False).ids
        assert r.n_tokens == len(ids)
        assert r.decoded_sha256 == hashlib.sha256(REFERENCE.decode(ids, skip_special_tokens=False).encode()).hexdigest()


def test_null_texts_count_nothing(frame):
    got = token_counts.count_tokens(frame([(1, None), (2, "")])).collect()
    assert [(r.n_tokens, r.score) for r in got] == [(0, 0.0)] * 2


def test_ties_keep_the_longest_last_piece():
    pieces = [("<unk>", 0.0), ("a", -1.0), ("b", -1.0), ("ab", -2.0), ("abc", -3.0), ("c", -1.0), ("▁", 0.0)]
    library = Tokenizer(models.Unigram(pieces, 0, False))
    counter = token_counts.UnigramCounter(pieces)
    rnd = random.Random(3)
    for _ in range(200):
        text = "".join(rnd.choice("abc") for _ in range(rnd.randint(1, 12)))
        assert counter.unit(text)[0] == len(library.encode(text).ids)
