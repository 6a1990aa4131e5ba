import base64
import hashlib
import zlib

import numpy as np
from coupled_spark import _tokenizer_assets
import pytest
import tiktoken
from coupled_spark.llm.byte_bpe import BacktrackingBPE, decode_ids, encode_digests, encode_texts, load_ranks
from coupled_spark.llm.packing import ChunkEncoder, binary_lengths, pack
from hypothesis import given, settings
from hypothesis import strategies as st
from tokenizers import Tokenizer

RANKS = _tokenizer_assets.path("byte_bpe_multi_50k.tiktoken")
WORDS = _tokenizer_assets.path("word_bpe_49k.json")
BPE = BacktrackingBPE(load_ranks(RANKS), _tokenizer_assets.PATTERN)
REFERENCE = tiktoken.Encoding("own", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=load_ranks(RANKS), special_tokens={})
PLAIN = Tokenizer.from_file(WORDS)
PLAIN.encode_special_tokens = True


@settings(max_examples=300, deadline=None)
@given(st.one_of(st.text(max_size=60), st.text("abet -_='\n", max_size=80), st.lists(st.sampled_from(["the", "ing", "ction", " ", "aaaa", "ß", "日本", "😀"]), max_size=20).map("".join)))
def test_bpe_equals_the_library(text):
    ids = BPE.encode(text)
    assert ids == REFERENCE.encode_ordinary(text)
    assert BPE.decode(ids) == text.encode()


def test_bpe_takes_long_pieces_in_linear_time():
    text = "a" * 20_000 + "=" * 20_000
    assert BPE.encode(text) == REFERENCE.encode_ordinary(text)


def test_bpe_frames(spark, docs_of):
    rows = [(1, "Hello wörld"), (2, None), (3, ""), (3, "")]
    got = {r.doc_id: r for r in encode_digests(docs_of(rows, clash=True), RANKS, _tokenizer_assets.PATTERN).collect()}
    ids = REFERENCE.encode_ordinary("Hello wörld")
    assert got[1].n_tokens == len(ids) and got[1].ids_sha256 == hashlib.sha256(",".join(map(str, ids)).encode()).hexdigest()
    assert got[2].n_tokens == 0 and got[2].decoded_sha256 == hashlib.sha256(b"").hexdigest()
    coded = encode_texts(docs_of(rows), RANKS, _tokenizer_assets.PATTERN)
    assert {r.doc_id: bytes(r.data) for r in decode_ids(coded, RANKS, _tokenizer_assets.PATTERN).collect()}[1] == "Hello wörld".encode()
    assert encode_digests(docs_of([]), RANKS, _tokenizer_assets.PATTERN).count() == 0


@settings(max_examples=200, deadline=None)
@given(st.text(st.characters(codec="utf-8"), max_size=60))
def test_chunks_equal_whole_text(text):
    enc = ChunkEncoder(WORDS, remember=5) if not hasattr(test_chunks_equal_whole_text, "enc") else test_chunks_equal_whole_text.enc
    test_chunks_equal_whole_text.enc = enc
    assert np.frombuffer(enc.encode_batch([text])[0], dtype="<u4").tolist() == PLAIN.encode(text, add_special_tokens=False).ids


def test_binary_lengths():
    assert binary_lengths(13, 8) == [8, 4, 1] and binary_lengths(16, 8) == [8, 8] and binary_lengths(1, 4096) == [1]
    assert all(sum(binary_lengths(n, 64)) == n for n in range(1, 300))


def test_packing_covers_every_id_once(spark, docs_of):
    rows = [(1, "Some words of a text, again and again. " * 200), (2, None), (3, ""), (4, "one"), (4, "one")]
    got = pack(docs_of(rows, clash=True), WORDS, max_len=256).collect()
    assert len({r.sequence_id for r in got}) == len(got) and all(r.offset == 0 for r in got)
    ids = PLAIN.encode(rows[0][1], add_special_tokens=False).ids + [2]
    mine = sorted((r for r in got if r.doc_id == 1), key=lambda r: r.start)
    at = 0
    for r in mine:
        assert r.start == at and r.length & (r.length - 1) == 0 and r.length <= 256 and r.doc_tokens == len(ids)
        assert r.ids_crc32 == zlib.crc32(np.array(ids[at : at + r.length], dtype="<u4").tobytes())
        at += r.length
    assert at == len(ids)
    assert [(r.length, r.doc_tokens) for r in got if r.doc_id in (2, 3)] == [(1, 1), (1, 1)]
    by_id = sorted(got, key=lambda r: r.sequence_id)
    assert [r.length for r in by_id] == sorted((r.length for r in got), reverse=True)
    assert pack(docs_of([]), WORDS).count() == 0
    with pytest.raises(ValueError):
        pack(docs_of(rows), WORDS, max_len=100)


def test_rank_file_is_read_whole():
    with open(RANKS, "rb") as f:
        assert len(load_ranks(RANKS)) == sum(1 for line in f if base64.b64decode(line.split()[0]))
