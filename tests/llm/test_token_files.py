import zlib

import numpy as np
import pytest

P = pytest.importorskip("streamwalk._tokenizer_assets")
from tokenizers import Tokenizer  # noqa: E402

from streamwalk.llm import token_files as T  # noqa: E402
from streamwalk.sources.scratch import Scratch  # noqa: E402

PATH = P.path("byte_bpe_50k.json")


def written(spark, rows):
    scratch = Scratch(spark, "test")
    return T.write_token_files(spark.createDataFrame(rows, "doc_id long, text string, start string"), scratch, PATH, P.PATTERN, 2, 50257)


def test_round_trip_and_offsets(spark):
    rng = np.random.default_rng(1)
    texts = ["", None, "a b", "日本語 ʃ text", "''s 'll \x1c\x85\xa0 a", "<|endoftext|> hi", "a<|endoftext|>", "<|endoftext|", "x" * 500 + " y", "w " * 9000] + ["".join(rng.choice(list("abc ñ\n"), 50)) for _ in range(80)]
    rows = [(int(i) * 7 % 61, t, "x") for i, t in enumerate(texts)] + [(None, "null id", "x"), (5, "dup", "x"), (5, "dup", "x")]
    got = T.read_token_files(written(spark, rows)).collect()
    library = Tokenizer.from_file(PATH)
    code = lambda t: library.encode(t or "", add_special_tokens=False).ids + [2]
    want = sorted((str(d), len(code(t)), zlib.crc32(np.array(code(t), "<u4").tobytes())) for d, t, _ in rows)
    assert sorted((str(r.doc_id), r.n_tokens, r.ids_crc32) for r in got) == want
    at, last = 0, -1
    for r in sorted(got, key=lambda r: r.start):
        assert r.start == at and (r.doc_id is None and at == 0 or r.doc_id >= last)
        at, last = at + r.n_tokens, -1 if r.doc_id is None else r.doc_id


def test_single_documents_and_damage(spark):
    path = written(spark, [(i, f"text {i}", "") for i in range(20)]).first().path
    f = T.TokenFile(path)
    assert f.ids(len(f.doc_ids) - 1)[-1] == 2 and int(f.counts[0]) == len(f.ids(0))
    name = path.removeprefix("file:")
    raw = bytearray(open(name, "rb").read())
    raw[int(f.offsets[1]) - 1] ^= 255
    open(name + "x", "wb").write(raw)
    with pytest.raises(Exception):
        T.TokenFile(name + "x").ids(0)


def test_frames_are_plain_zstandard(spark):
    import zstandard

    path = written(spark, [(1, "one text", ""), (2, "two", "")]).first().path
    raw = open(path.removeprefix("file:"), "rb").read()
    assert zstandard.ZstdDecompressor().stream_reader(raw, read_across_frames=True).read()[-2:] == b"\x02\x00"


def test_empty_table(spark):
    assert T.read_token_files(written(spark, [])).collect() == []
