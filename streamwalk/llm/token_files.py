"""Token ids in zstandard files that can be read at any document.

A file holds one independent zstandard frame per document, then a skippable frame with the doc_ids
and id counts, then the seek table of the public seekable format (sizes and a checksum per frame).
A reader needs the two trailing frames and the frames of the documents it was asked for.
"""

from __future__ import annotations

import json
import struct
import zlib
from functools import lru_cache
from itertools import chain

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..sources.files import open_input, write_whole
from ..sources.scratch import Scratch
from .common import short_batches, worker_state
from .prefix_bpe import UNSETTLED, splitter

# Fixed values of the seekable format.
SEEK_FRAME = 0x184D2A5E
SEEK_FOOTER = 0x8F92EAB1
CHECKSUMS = 0x80
#: Skippable frame used for the document index.
INDEX_FRAME = 0x184D2A50
#: Distinct pieces kept by a Python worker between batches, and the longest of them in characters.
CACHE_PIECES, LONG_PIECE = 400_000, 64


def _load(path: str, pattern: str) -> tuple:
    import os
    import re

    os.environ["TOKENIZERS_PARALLELISM"] = "false"
    from tokenizers import Tokenizer

    tokenizer = Tokenizer.from_file(path)
    if json.loads(tokenizer.pre_tokenizer.__getstate__())["type"] != "ByteLevel" or tokenizer.normalizer is not None:
        raise ValueError(f"{path}: only byte-level tokenizers without a normaliser are encoded by piece")
    added = [re.escape(t.content) for t in tokenizer.get_added_tokens_decoder().values()]
    return (tokenizer, splitter(pattern), re.compile("|".join([f"[^\\x00-{chr(UNSETTLED - 1)}]", *added])).search, {})


def _worker(path: str, pattern: str) -> tuple:
    """Tokenizer, splitter and piece caches of this Python worker, kept from task to task."""
    return worker_state(("token_files", path, pattern), lambda: _load(path, pattern))


@lru_cache
def byte_letters() -> dict[int, str]:
    """The letter that stands for each byte in a byte-level vocabulary: itself if it is printable in
    Latin-1, and the others in turn from U+0100."""
    shown = [*range(0x21, 0x7F), *range(0xA1, 0xAD), *range(0xAE, 0x100)]
    hidden = [b for b in range(256) if b not in shown]
    return {b: chr(b) for b in shown} | {b: chr(0x100 + k) for k, b in enumerate(hidden)}


class PieceIds(dict):
    """Packed ids by piece; a piece that is asked for the first time is merged by the library's model."""

    def __init__(self, merge, code: str):
        super().__init__()
        self.merge, self.code, self.letters = merge, code, byte_letters()

    def pack(self, ids: list[int]) -> bytes:
        return struct.pack(f"<{len(ids)}{self.code}", *ids)

    def __missing__(self, piece: str) -> bytes:
        ids = [t.id for t in self.merge(piece.encode().decode("latin-1").translate(self.letters))]
        packed = self.pack(ids)
        if len(piece) <= LONG_PIECE:
            self[piece] = packed
        return packed


def encode_texts(texts: list[str], path: str, pattern: str, width: str) -> list[bytes]:
    """Ids of whole texts by the tokenizers library, as little-endian numbers of type ``width``.

    The library cuts a text into pieces by ``pattern`` and merges each piece on its own, so its model
    is asked for a piece's ids once and they are kept.  Texts with characters on which
    regular-expression engines may differ, and texts that hold an added token (which the library makes
    one id), go to the library whole.
    """
    tokenizer, split, unsettled, caches = _worker(path, pattern)
    if width not in caches:
        caches[width] = PieceIds(tokenizer.model.tokenize, {"<u2": "H", "<u4": "I"}[width])
    cache = caches[width]
    if len(cache) > CACHE_PIECES:
        cache.clear()
    of, cut = cache.__getitem__, getattr(split, "settled", split)
    return [cache.pack(tokenizer.encode(t, add_special_tokens=False).ids) if unsettled(t) else b"".join(map(of, cut(t))) for t in texts]


def file_chunks(documents, width: str, level: int = 3):
    """Bytes of one file from (doc_id or None, ids as numbers of numpy type ``width``)."""
    import xxhash
    import zstandard

    squeeze = zstandard.ZstdCompressor(level=level)
    frames, index, count, size = [], [], 0, np.dtype(width).itemsize
    for doc_id, plain in documents:
        packed = squeeze.compress(plain)
        frames.append(struct.pack("<III", len(packed), len(plain), xxhash.xxh64_intdigest(plain) & 0xFFFFFFFF))
        index.append(struct.pack("<?qQ", doc_id is None, doc_id or 0, len(plain) // size))
        count += 1
        yield packed
    body = struct.pack("<B", size) + b"".join(index)
    yield struct.pack("<II", INDEX_FRAME, len(body)) + body
    table = b"".join(frames) + struct.pack("<IBI", count, CHECKSUMS, SEEK_FOOTER)
    yield struct.pack("<II", SEEK_FRAME, len(table)) + table


class TokenFile:
    """Reader of one file: the two trailing frames at once, documents on demand."""

    def __init__(self, uri: str):
        import zstandard

        self._file = open_input(uri)
        self._expand = zstandard.ZstdDecompressor()
        end = self._file.size()
        count, flags, magic = struct.unpack("<IBI", self._at(end - 9, 9))
        if magic != SEEK_FOOTER or not flags & CHECKSUMS:
            raise ValueError(f"{uri}: no seek table with checksums")
        start = end - 9 - 12 * count
        self.frames = np.frombuffer(self._at(start, 12 * count), dtype="<u4").reshape(count, 3)
        self.offsets = np.concatenate([[0], np.cumsum(self.frames[:, 0], dtype=np.int64)])
        head = int(self.offsets[-1])
        magic, size = struct.unpack("<II", self._at(head, 8))
        if magic != INDEX_FRAME:
            raise ValueError(f"{uri}: no document index")
        body = self._at(head + 8, size)
        self.width = {2: "<u2", 4: "<u4"}[body[0]]
        entries = np.frombuffer(body[1:], dtype=np.dtype([("null", "?"), ("doc", "<i8"), ("n", "<u8")]))
        self.doc_ids = [None if e["null"] else int(e["doc"]) for e in entries]
        self.counts = entries["n"].astype(np.int64)

    def _at(self, offset: int, size: int) -> bytes:
        self._file.seek(offset)
        return self._file.read(size)

    def ids(self, k: int) -> np.ndarray:
        """Ids of the k-th document; the frame's checksum is verified."""
        import xxhash

        packed, plain_size, checksum = (int(x) for x in self.frames[k])
        plain = self._expand.decompress(self._at(int(self.offsets[k]), packed), max_output_size=plain_size)
        if len(plain) != plain_size or xxhash.xxh64_intdigest(plain) & 0xFFFFFFFF != checksum:
            raise ValueError(f"frame {k} is damaged")
        return np.frombuffer(plain, dtype=self.width)

    def close(self) -> None:
        self._file.close()


def write_token_files(docs: DataFrame, scratch: Scratch, tokenizer_path: str, pattern: str, end_id: int, vocabulary: int) -> DataFrame:
    """Encode ``text`` and write the ids in ascending doc_id order; returns the manifest.

    Documents are dealt by ranges of doc_id (equal ids by text, so that a repeated id is dealt out
    too) and sorted inside each range: the order over files and inside them is that of doc_id, null
    first.  Each document ends in ``end_id``; a null or empty text is only that.  A task streams its
    documents, so memory is bounded by a batch.  Manifest: part, path, n_docs, n_tokens.
    """
    short_batches(docs.sparkSession)
    folder, width = scratch.folder("tokens"), "<u2" if max(vocabulary - 1, end_id) < 1 << 16 else "<u4"
    ordered = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").withColumn("tie", F.xxhash64("text")).repartitionByRange("doc_id", "tie").sortWithinPartitions("doc_id", "tie")

    end = int(end_id).to_bytes(np.dtype(width).itemsize, "little")

    def run(batches):
        total = [0, 0]

        def documents():
            for batch in batches:
                texts = [x or "" for x in batch.column(1).to_pylist()]
                for doc_id, ids in zip(batch.column(0).to_pylist(), encode_texts(texts, tokenizer_path, pattern, width)):
                    total[0] += 1
                    total[1] += len(ids) // len(end) + 1
                    yield doc_id, ids + end

        part = TaskContext.get().partitionId()
        first = next(stream := documents(), None)
        if first is not None:
            path = write_whole(folder, f"tokens-{part:06d}", file_chunks(chain([first], stream), width))
            yield pa.RecordBatch.from_pydict({"part": pa.array([part], pa.int32()), "path": [path], "n_docs": pa.array([total[0]], pa.int64()), "n_tokens": pa.array([total[1]], pa.int64())})

    written = ordered.select("doc_id", "text").mapInArrow(run, "part int, path string, n_docs long, n_tokens long")
    return scratch.save(written.repartition(1), "manifest")  # a row per file: one small table, not one per partition


def read_token_files(manifest: DataFrame, rows: int = 1024) -> DataFrame:
    """Read every document of the files: doc_id, start, n_tokens, ids_crc32.

    ``start`` counts the ids of all documents before, over all files: the files' totals are summed
    over the manifest, which has a row per file.  An empty manifest gives no rows.
    """
    before = Window.orderBy("part").rowsBetween(Window.unboundedPreceding, -1)
    files = manifest.withColumn("base", F.coalesce(F.sum("n_tokens").over(before), F.lit(0)))
    files = files.select("path", "base").repartition(max(1, manifest.count()))

    def run(batches):
        for batch in batches:
            for path, base in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist()):
                f = TokenFile(path)
                starts = base + np.concatenate([[0], np.cumsum(f.counts)[:-1]]).astype(np.int64)
                for lo in range(0, len(f.doc_ids), rows):
                    span = range(lo, min(lo + rows, len(f.doc_ids)))
                    ids = [f.ids(k) for k in span]
                    yield pa.RecordBatch.from_pydict({
                        "doc_id": pa.array([f.doc_ids[k] for k in span], pa.int64()),
                        "start": pa.array(starts[lo : lo + len(span)]),
                        "n_tokens": pa.array([len(x) for x in ids], pa.int64()),
                        "ids_crc32": pa.array([zlib.crc32(x.astype("<u4").tobytes()) for x in ids], pa.int64()),
                    })
                f.close()

    return files.mapInArrow(run, "doc_id long, start long, n_tokens long, ids_crc32 long")
