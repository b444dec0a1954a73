from __future__ import annotations

import hashlib
import zlib
from collections import Counter

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from vecfloat import _tokenizer_assets as public
from vecfloat.llm import bpe_tree, token_binary
from vecfloat.llm._stage import new_path, stage

TEXT = st.text(alphabet=st.one_of(st.sampled_from("ab cde \n\t.,'é中1sS 　\x1c"), st.characters(codec="utf-8")), max_size=80)


@pytest.fixture(scope="module")
def library():
    import tiktoken

    ranks = bpe_tree.read_ranks(public.path("byte_bpe_multi_50k.tiktoken"))
    return tiktoken.Encoding("own", pat_str=public.PATTERN, mergeable_ranks=ranks, special_tokens={})


@pytest.fixture(scope="module")
def codec():
    return bpe_tree.codec(public.path("byte_bpe_multi_50k.tiktoken"), public.PATTERN)


@pytest.fixture(scope="module")
def tokenizer():
    from tokenizers import Tokenizer

    return Tokenizer.from_file(public.path("byte_bpe_50k.json"))


def runs(r):
    return [r.flat[a : a + n].tolist() for a, n in zip(r.begin, r.size, strict=True)]


@settings(max_examples=80, deadline=None)
@given(st.lists(TEXT, max_size=12))
def test_tree_encodes_as_the_library(codec, library, texts):
    import pyarrow as pa

    got = runs(codec.encode(pa.array(texts, pa.string())))
    assert got == [library.encode_ordinary(t) for t in texts]
    assert all(codec.decode(np.array(i, np.int64)) == t.encode() for i, t in zip(got, texts, strict=True))


@settings(max_examples=60, deadline=None)
@given(st.binary(min_size=1, max_size=200))
def test_list_tree_and_side_by_side_trees_agree(codec, piece):
    """Any bytes, also such as are no text; widths on both sides of the limit."""
    one = codec.bpe.encode_piece(piece)
    assert b"".join(codec.bpe.tokens[i] for i in one) == piece
    assert runs(codec.bpe.encode_pieces([piece, b"a", piece[:3] or b"b"]))[0] == one


def test_long_pieces(codec, library):
    for text in ("x" * 50_000, "ab" * 9000, "é中" * 5000, "aaaaaaaab" * 3000):
        assert codec.bpe.encode_piece(text.encode()) == library.encode_ordinary(text)


def test_memory_of_a_long_piece(codec):
    """Some 40 bytes a byte of the piece, and a few objects."""
    import tracemalloc

    piece = b"qzxv" * 50_000
    tracemalloc.start()
    ids = codec.bpe.encode_piece(piece)
    peak = tracemalloc.get_traced_memory()[1]
    tracemalloc.stop()
    assert b"".join(codec.bpe.tokens[i] for i in ids) == piece and peak < 130 * len(piece)


def test_bpe_on_odd_rows(odd_docs, odd_rows, library):
    want = Counter()
    for r in odd_rows:
        ids = library.encode_ordinary(r[1] or "")
        want[r[0], len(ids), hashlib.sha256(",".join(map(str, ids)).encode()).hexdigest(), hashlib.sha256((r[1] or "").encode()).hexdigest(), tuple(ids)] += 1
    got = bpe_tree.encoded(odd_docs, public.path("byte_bpe_multi_50k.tiktoken"), public.PATTERN).collect()
    assert Counter((r.doc_id, r.n_tokens, r.ids_sha256, r.decoded_sha256, tuple(r.ids)) for r in got) == want


def test_bpe_on_nothing(no_docs):
    assert bpe_tree.encoded(no_docs, public.path("byte_bpe_multi_50k.tiktoken"), public.PATTERN).count() == 0


@given(st.lists(st.integers(0, 2**32 - 1), max_size=300))
def test_pack_and_unpack(values):
    x = np.array(values, np.uint32)
    control, data = token_binary.pack(x)
    assert len(control) == -(-len(x) // 4)
    assert (token_binary.unpack(len(x), control, data) == x).all()


def test_codes_are_byte_aligned():
    control, data = token_binary.pack(np.array([5, 256, 65536, 2**24, 0], np.uint32))
    assert control == bytes([0b11100100, 0]) and data == bytes([5, 0, 1, 0, 0, 1, 0, 0, 0, 1, 0])


def files_of(docs, end_id=0):
    spark = docs.sparkSession
    tokens, dtype = token_binary.tokenized(docs, public.path("byte_bpe_50k.json"), public.PATTERN, end_id)
    tokens = stage(tokens, "test-tokens")
    folder = new_path(spark, "test-files")
    token_binary.write(tokens, dtype, folder)
    return folder


def test_files_on_odd_rows(spark, odd_docs, odd_rows, tokenizer):
    want, start = [], 0
    for i, text in sorted(((r[0], r[1]) for r in odd_rows), key=lambda x: (x[0] is not None, x[0] or 0)):
        ids = [*tokenizer.encode(text or "", add_special_tokens=False).ids, 0]
        want.append((i, start, len(ids), zlib.crc32(np.array(ids, "<u4").tobytes()), ids))
        start += len(ids)
    folder = files_of(odd_docs)
    got = sorted(((r.doc_id, r.start, r.n_tokens, r.ids_crc32, list(r.ids)) for r in token_binary.read(spark, folder).collect()), key=lambda x: x[1])
    assert got == want
    ranks = spark.read.parquet(f"{folder}/ranks").orderBy("rank").collect()
    assert [r.rank for r in ranks] == list(range(len(ranks))) and [r.n for r in ranks] == sorted((r.n for r in ranks), reverse=True)


def test_blocks_are_cut_and_read_in_order(spark, small_docs, monkeypatch, tokenizer):
    folder = files_of(small_docs)
    got = token_binary.read(spark, folder).orderBy("doc_id").collect()
    start = 0
    for r in got:
        assert r.start == start
        start += r.n_tokens
    by_id = {r.doc_id: r.text for r in small_docs.collect()}
    assert all(list(r.ids) == [*tokenizer.encode(by_id[r.doc_id], add_special_tokens=False).ids, 0] for r in got)


def test_strings_of_special_tokens(tokenizer):
    """As the library has them, or as text on request."""
    import pyarrow as pa

    texts = ["hello <|endoftext|> x", "plain words", "<|endoftext|>", None, "a<|endoftext|><|endoftext|>b", "<|endoftext |>"]
    for as_text in (False, True):
        tokenizer.encode_special_tokens = as_text
        want = [tokenizer.encode(t or "", add_special_tokens=False).ids for t in texts]
        tokenizer.encode_special_tokens = False
        assert runs(token_binary.LibraryEncoder(public.path("byte_bpe_50k.json"), public.PATTERN, as_text).encode(pa.array(texts))) == want
        assert (50256 in want[0]) != as_text


def test_files_on_nothing(spark, no_docs):
    assert token_binary.read(spark, files_of(no_docs)).count() == 0


def test_batches_are_sliced_by_bytes_and_keep_their_rows():
    import pyarrow as pa

    from vecfloat.llm._stage import _in_parts

    texts = ["x" * n for n in (10, 500, 3, 0, 2000, 40, 40, 900)] + [None, "y" * 100]
    batch = pa.RecordBatch.from_arrays([pa.array(range(len(texts))), pa.array(texts)], ["i", "t"])
    parts = list(_in_parts(iter([batch.slice(1), batch.slice(0, 1), batch.slice(0, 0)]), 600))
    assert [t for p in parts for t in p.column(1).to_pylist()] == texts[1:] + texts[:1] and len(parts) > 4
    assert all(p.num_rows == 1 or sum(len(t or "") for t in p.column(1).to_pylist()) <= 600 for p in parts)


def test_a_bound_of_the_session_is_kept(spark, small_docs):
    key = "spark.sql.execution.arrow.maxBytesPerBatch"
    spark.conf.set(key, "3000000")
    bpe_tree.encoded(small_docs, public.path("byte_bpe_multi_50k.tiktoken"), public.PATTERN).count()
    assert spark.conf.get(key) == "3000000"
    spark.conf.unset(key)
    bpe_tree.encoded(small_docs, public.path("byte_bpe_multi_50k.tiktoken"), public.PATTERN)
    assert spark.conf.get(key) == str(8 << 20)
    spark.conf.unset(key)
