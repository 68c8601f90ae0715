import hashlib
import random

import pytest

P = pytest.importorskip("streamwalk._tokenizer_assets")
import tiktoken  # noqa: E402

from streamwalk.llm import prefix_bpe as B  # noqa: E402

PATH = P.path("byte_bpe_multi_50k.tiktoken")
TEXTS = ["", None, " ", "a", "Hello, world's  end\n\n x", "été äöü ñandú 日本語 🙂🙂", "x" * 5000, "\x1c\x85\xa0 tab\tend ", "ab" * 700 + "!", "<|endoftext|>", "1234567 89", "same", "same"]


@pytest.fixture(scope="module")
def library():
    return tiktoken.Encoding("own", pat_str=P.PATTERN, mergeable_ranks=B.load_ranks(PATH), special_tokens={})


def test_equals_the_library_on_any_text(spark, library):
    rows = [(i if i % 5 else None, t, "clash") for i, t in enumerate(TEXTS)]
    got = B.encode_documents(spark.createDataFrame(rows, "doc_id long, text string, n_tokens string"), PATH, P.PATTERN, ids=True).collect()
    want = []
    for d, t, _ in rows:
        ids = library.encode_ordinary(t or "")
        want.append((d, len(ids), hashlib.sha256(",".join(map(str, ids)).encode()).hexdigest(), hashlib.sha256((t or "").encode()).hexdigest(), ids))
    assert sorted(map(tuple, got), key=str) == sorted(want, key=str)


def test_random_bytes_of_pieces(library):
    encoder, rng = B.PrefixEncoder(B.load_ranks(PATH)), random.Random(2)
    for _ in range(300):
        piece = "".join(rng.choice("abcdeéthionñß") for _ in range(rng.randrange(1, 40))).encode()
        assert encoder.encode(piece) == library._encode_single_piece(piece)


def test_seam_rule_equals_merging():
    encoder, rng = B.PrefixEncoder(B.load_ranks(PATH)), random.Random(7)
    common = [t for t in sorted(encoder.bytes_of)[:6000] if encoder.stays(t)]
    for _ in range(20000):
        a, b = rng.choice(common), rng.choice(common)
        assert encoder.apart(a, b) == (encoder.merge(encoder.bytes_of[a] + encoder.bytes_of[b]) == [a, b])
    assert encoder.in_order


def test_edits_near_and_appends():
    encoder, rng = B.PrefixEncoder(B.load_ranks(PATH)), random.Random(4)
    text = B.EditableText(encoder, "".join(rng.choice("abcdethion") for _ in range(4000)).encode())
    for _ in range(30):
        at = rng.randrange(len(text.piece))
        fresh = text.edit(at, rng.randrange(4), rng.choice([b"", b"the", b"qx"]))
        assert text.tokens() == encoder.walk_back(B.EditableText(encoder, text.piece).ends)
        assert fresh < 1500
    text.append(b"ing")
    assert text.tokens() == B.EditableText(encoder, text.piece).tokens()
    assert encoder.decode(text.tokens()) == text.piece


def test_empty_table(spark):
    assert B.encode_documents(spark.createDataFrame([], "doc_id long, text string"), PATH, P.PATTERN).collect() == []
