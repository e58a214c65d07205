import hashlib
import random

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from hubwalk.llm import bpe, common


@pytest.fixture(scope="module")
def library(vocab):
    from tokenizers import Tokenizer

    return Tokenizer.from_file(vocab)


def test_equals_library_on_random_texts(vocab, library):
    own, r = bpe.codec(vocab), random.Random(3)
    for _ in range(3000):
        text = "".join(r.choice("  \n\tthe'sreandingtionaeiou.,;!?0123ÉéüABC日本😀a‍-=") for _ in range(r.randrange(1, 60)))
        want = library.encode(text, add_special_tokens=False).ids
        assert own.encode(text).tolist() == want and own.decode(np.array(want, "<u4")) == text


@settings(max_examples=200, deadline=None)
@given(st.text(max_size=80))
def test_equals_library_on_any_text(vocab, library, text):
    assert bpe.codec(vocab).encode(text).tolist() == library.encode(text, add_special_tokens=False).ids


def test_hard_pieces(vocab, library):
    own = bpe.codec(vocab)
    for text in ("a" * 3000, " " * 999 + "x", "ab" * 1500, "<|endoftext|>", "x <|endoftext|>  <|endoftext|> y", "<|endoftext|", "  "):
        assert own.encode(text).tolist() == library.encode(text, add_special_tokens=False).ids
        assert own.decode(own.encode(text)) == text
    assert 50256 not in own.encode("<|endoftext|>", added=False)


def test_border_table_agrees_with_merging(vocab, library):
    own, r = bpe.codec(vocab), random.Random(5)
    for _ in range(2000):
        a, b = (r.randrange(50256) for _ in range(2))
        text = own.words[a] + own.words[b]
        try:
            want = [t for t in own.encode_piece(text)] == [a, b]
        except ValueError:
            continue
        assert own.compatible(a, b) == want


def test_memory_stays_bounded(vocab):
    own = bpe.Codec(vocab, memo_room=20_000)
    text = " ".join(f"w{k}x" for k in range(500))
    assert own.decode(own.encode(text)) == text and len(own.memo.new) <= 50 and len(own.memo.old) <= 50


def test_a_worker_holds_one_operator_only(vocab):
    own = bpe.codec(vocab)
    assert bpe.codec(vocab) is own
    common.held("another", dict)
    assert bpe.codec(vocab) is not own and len(common._HELD) == 1


def test_chunks_are_bounded_by_bytes():
    import pyarrow as pa

    batch = pa.RecordBatch.from_pydict({"t": ["x" * 1000] * 300})
    parts = list(common.chunks(batch, 512, 10_000))
    assert sum(p.num_rows for p in parts) == 300 and max(p.num_rows for p in parts) <= 10
    assert list(common.chunks(batch.slice(0, 0))) == []


def test_rows(odd_rows, no_rows, vocab, library):
    out = bpe.round_trip(odd_rows, vocab).collect()
    assert len(out) == odd_rows.count()
    texts = [r["text"] or "" for r in odd_rows.collect()]
    for r, t in zip(out, texts, strict=True):
        ids = library.encode(t, add_special_tokens=False).ids
        assert (r["n_tokens"], r["ids_sha256"], r["decoded_sha256"]) == (len(ids), hashlib.sha256(np.array(ids, "<u4").tobytes()).hexdigest(), hashlib.sha256(t.encode()).hexdigest())
    both = bpe.decode(bpe.encode(odd_rows, vocab), vocab).collect()
    assert [r["decoded"] for r in both] == texts and both[0]["key"] == 1.5
    assert bpe.round_trip(no_rows, vocab, with_ids=True).count() == 0
