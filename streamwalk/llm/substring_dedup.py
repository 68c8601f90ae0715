"""Repeated passages by suffix subtrees over words, partitioned by variable-length prefixes.

1. Documents are written to block files of bounded size; later steps read blocks, not the input.
2. A suffix can only reach an internal node of depth ``window`` if its first ``window`` words stand
   elsewhere too.  Each block deals the sorted hashes of its windows, as gaps, to hash ranges; a
   range marks those that two blocks hold or that one block holds twice.
3. Marked windows tell their ranges which word stands before them.  A window with more than one word
   before it (or a text's beginning) is where a maximal repeat can begin: a start.  Windows with one
   of ``ANCHORS`` hashes are starts too, which keeps what hangs on a start short.  Being a start is a
   property of the window's words, so all places of a passage have the same starts.
4. A suffix is kept for each start, up to the windows before the next start: what two places have in
   common from a start on is in both suffixes, and every shared window hangs on a start that is
   shared too.  A block keeps one of equal suffixes with its least doc_id.  Suffixes go to groups that
   are bounded by prefixes, as long as needed to part neighbouring samples, so that frequent beginnings
   get long prefixes; the number of groups makes a group fit in memory.
5. A group sorts the words of its suffixes, which is the subtree's leaf order; common prefixes of
   neighbours are its internal nodes.  Walking them, each leaf finds the deepest node, ``window`` words
   or more, that holds a document of smaller doc_id: so many words of it are repeats.
6. Each block reads the depths of its suffixes and cuts the covered words.

Hashes of 64 bits only choose which suffixes meet; subtrees compare the words themselves.  No
step holds more than a block, a range or a group; a passage in very many documents has one suffix
per block and continuation.
"""

from __future__ import annotations

import hashlib
import io
from bisect import bisect_right

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..sources.files import open_input, read_whole, write_whole
from ..sources.scratch import Scratch
from .common import fresh_worker, raw_texts, short_batches, words_of

#: Text bytes of a block, windows of a range, suffix bytes of a group: what one task holds.
BLOCK_BYTES = 6_000_000
RANGE_WINDOWS = 1_000_000
GROUP_BYTES = 12_000_000
#: One window in so many is a start by its hash.
ANCHORS = 64
#: Windows sampled to place the prefixes; this bounds what the driver sees and only moves boundaries.
SAMPLED = 1 << 15
MOST_TASKS = 20_000
#: Stands for a null doc_id: no document is smaller because of it.
NO_ID = np.iinfo(np.int64).max
#: Bytes of the longest word that is hashed with the others, a multiple of eight.
LONG_WORD = 64
SEED = 1312

_STEP = np.uint64(0xD6E8FEB86659FD93)
_BLANK = np.isin(np.arange(256), [9, 10, 11, 12, 13, 32])


def _mix(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> np.uint64(32))) * np.uint64(0xD6E8FEB86659FD93)
    x = (x ^ (x >> np.uint64(32))) * np.uint64(0xD6E8FEB86659FD93)
    return x ^ (x >> np.uint64(32))


def hash_words(raws: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
    """64-bit hashes of all words of the texts, in order, and the number of words of each text.

    Words are taken from the joined bytes, eight bytes of all words at a time; the few that are
    longer than ``LONG_WORD`` are hashed one by one.
    """
    from xxhash import xxh3_64_intdigest

    joined = b"\n" + b"\n".join(raws) + b"\n" + bytes(8)
    n = len(joined) - 8
    blank = _BLANK[np.frombuffer(joined, np.uint8)[:n]]
    edges = np.flatnonzero(blank[1:] != blank[:-1]) + 1
    begin, length = edges[0::2], edges[1::2] - edges[0::2]
    counts = np.diff(np.searchsorted(begin, np.r_[0, np.cumsum([len(r) + 1 for r in raws], dtype=np.int64)] + 1))
    eights = np.ndarray((n + 1,), "<u8", joined, 0, (1,))  # the eight bytes from each place on
    hashes = _mix(length.astype(np.uint64) + np.uint64(SEED))
    at = np.flatnonzero(length <= LONG_WORD)
    for k in range(0, LONG_WORD, 8):
        at = at[length[at] > k]
        unused = np.maximum(k + 8 - length[at], 0).astype(np.uint64) << np.uint64(3)  # bits beyond the word's end
        hashes[at] = _mix(hashes[at] ^ (eights[begin[at] + k] << unused))
    for i in np.flatnonzero(length > LONG_WORD).tolist():
        hashes[i] = xxh3_64_intdigest(joined[begin[i] : begin[i] + length[i]], SEED)
    return hashes, counts.astype(np.int64)


def window_hashes(words: np.ndarray, counts: np.ndarray, window: int) -> tuple[np.ndarray, np.ndarray]:
    """Positions at which a window of one text starts, and the windows' hashes."""
    n = len(words) - window + 1
    if n <= 0:
        return np.empty(0, np.int64), np.empty(0, np.uint64)
    total = np.zeros(n, np.uint64)
    for j in range(window):
        total = total * _STEP + words[j : n + j]
    ends = np.repeat(np.cumsum(counts), counts)[:n]
    at = np.flatnonzero(np.arange(n) + window <= ends)
    return at, _mix(total[at])


def pack_gaps(values: np.ndarray) -> bytes:
    """Sorted distinct numbers as gaps, seven bits a byte, the high bit set on all but the last byte."""
    gaps = np.diff(values, prepend=np.uint64(0)).astype(np.uint64)
    size = np.ones(len(gaps), np.int64)
    for k in range(1, 10):
        size += gaps >> np.uint64(7 * k) > 0
    ends = np.cumsum(size)
    out = np.empty(int(ends[-1]) if len(ends) else 0, np.uint8)
    for k in range(int(size.max(initial=0))):
        has = size > k
        out[(ends - size)[has] + k] = (gaps[has] >> np.uint64(7 * k) & np.uint64(127)).astype(np.uint8) | np.where(size[has] > k + 1, 128, 0).astype(np.uint8)
    return out.tobytes()


def unpack_gaps(blob: bytes) -> np.ndarray:
    raw = np.frombuffer(blob, np.uint8)
    last = np.flatnonzero(raw < 128)
    first = np.r_[0, last[:-1] + 1] if len(last) else last
    size = last - first + 1
    gaps = np.zeros(len(last), np.uint64)
    for k in range(int(size.max(initial=0))):
        has = size > k
        gaps[has] |= (raw[first[has] + k] & np.uint8(127)).astype(np.uint64) << np.uint64(7 * k)
    return np.cumsum(gaps, dtype=np.uint64)


def common_words(a: bytes, b: bytes) -> int:
    """Words that two suffixes have in common at the front; a blank ends each word."""
    low, high = 0, min(len(a), len(b))
    if a[:high] == b[:high]:
        return a.count(b" ", 0, high)
    while high - low > 1:  # a and b agree on low bytes and differ within high
        mid = (low + high) // 2
        if a[low:mid] == b[low:mid]:
            low = mid
        else:
            high = mid
    return a.count(b" ", 0, low)


def deepest(leaves: list[tuple[bytes, int]], window: int) -> list[int]:
    """For each leaf (suffix, doc_id), leaves sorted by suffix: the depth of the deepest internal node of
    ``window`` words or more that holds a smaller doc_id, else 0."""
    n = len(leaves)
    apart = [0] + [common_words(leaves[i - 1][0], leaves[i][0]) for i in range(1, n)] + [0]
    depth = [0] * n
    for order, lag in ((range(n), 0), (range(n - 1, -1, -1), 1)):
        nodes: list[list[int]] = []  # nodes open at this leaf: depth, least doc_id on the side walked
        for i in order:
            near = apart[i + lag]
            least = NO_ID
            while nodes and nodes[-1][0] >= near:
                least = min(least, nodes.pop()[1])
            if near >= window:
                nodes.append([near, least])
                own = leaves[i][1]
                for d, smallest in reversed(nodes):
                    if smallest < own:
                        depth[i] = max(depth[i], d)
                        break
            nodes.append([1 << 60, leaves[i][1]])
    return depth


def maximal_repeats(leaves: list[tuple[bytes, int, int, int]], window: int):
    """Internal nodes (suffix, depth, number, least doc_id) of ``window`` words or more whose places have
    different words before them; leaves are (suffix, doc_id, number, word before or -1 for several)."""
    open_: list[list] = []  # depth, number, least doc_id, word before
    previous = b""
    for i in range(len(leaves) + 1):
        near = common_words(previous, leaves[i][0]) if 0 < i < len(leaves) else 0
        held = None
        while open_ and open_[-1][0] > near:
            node = open_.pop()
            if held:
                node = _joined(node, held)
            held = node
            if window <= node[0] and node[1] > 1 and node[3] == -1:
                yield previous, node[0], node[1], node[2]
        if held:
            if open_ and open_[-1][0] == near:
                open_[-1] = _joined(open_[-1], held)
            elif near:
                open_.append([near, *held[1:]])
        if i < len(leaves):
            previous, doc, number, left = leaves[i]
            length = previous.count(b" ")
            if open_ and open_[-1][0] == length:
                open_[-1] = _joined(open_[-1], [length, number, doc, left])
            else:
                open_.append([length, number, doc, left])


def _joined(a: list, b: list) -> list:
    return [a[0], a[1] + b[1], min(a[2], b[2]), a[3] if a[3] == b[3] else -1]


def prefixes(sample: list[bytes], groups: int) -> list[bytes]:
    """Lower bounds of groups 1, 2, ...: prefixes of whole words just long enough to differ from the sample before."""
    sample = sorted(set(sample))
    out = []
    for c in sorted({len(sample) * k // groups for k in range(1, groups)}):
        if 0 < c < len(sample):
            deep = common_words(sample[c - 1], sample[c]) + 1
            out.append(b" ".join(sample[c].split(b" ")[:deep]) + b" ")
    return sorted(set(out))


def tallied(values: np.ndarray, bits: int = 64) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Order that sorts the values (of ``bits`` bits), the distinct ones, and how often each stands."""
    place = np.uint64(max(len(values) - 1, 1).bit_length())
    if bits + int(place) <= 64:  # value and place in one number sort faster than places by value
        both = np.sort(values << place | np.arange(len(values), dtype=np.uint64))
        order, ranked = (both & ((np.uint64(1) << place) - np.uint64(1))).astype(np.int64), both >> place
    else:
        order = np.argsort(values)
        ranked = values[order]
    return order, *_runs(ranked)


def _runs(ranked: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Distinct numbers of a sorted array, and how often each stands."""
    first = np.flatnonzero(np.r_[True, ranked[1:] != ranked[:-1]]) if len(ranked) else np.empty(0, np.int64)
    return ranked[first], np.diff(np.r_[first, len(ranked)])


def _packed(*arrays: np.ndarray) -> bytes:
    import zstandard

    sink = io.BytesIO()
    np.savez(sink, *arrays)
    return zstandard.ZstdCompressor(level=1).compress(sink.getvalue())


def _unpacked(uri: str) -> list[np.ndarray]:
    import zstandard

    with np.load(io.BytesIO(zstandard.ZstdDecompressor().decompress(read_whole(uri)))) as data:
        return [data[k] for k in data.files]


class Block:
    """A block file's rows; without the texts' numbers of words also the hashes of words and windows."""

    def __init__(self, path: str, window: int, id_column: str, text_column: str, counts: np.ndarray | None = None):
        with open_input(path) as f:
            self.table = pa.ipc.open_stream(f).read_all()
        self.path, self.window = path, window
        self.raws = raw_texts(self.table.column(text_column).combine_chunks())
        ids = self.table.column(id_column).combine_chunks().cast(pa.int64())
        self.ids = ids.fill_null(NO_ID).to_numpy(zero_copy_only=False).astype(np.int64)
        if counts is None:
            self.words, counts = hash_words(self.raws)
            self.at, self.hashes = window_hashes(self.words, counts, window)
        self.counts = counts
        self.base = np.cumsum(self.counts) - self.counts
        self.doc_of = np.repeat(np.arange(len(self.counts)), self.counts)
        self._split = -1, []

    def short(self, bits: int) -> np.ndarray:
        return self.hashes >> np.uint64(64 - bits)

    def marked(self, bits: int, marks: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Rows of the marked windows in order of hash and place, and the number of each one's distinct window."""
        order, _, times = tallied(self.short(bits), bits)
        pick = np.sort(order[np.repeat(marks, times)])
        pick = pick[np.argsort(self.hashes[pick], kind="stable")]
        h = self.hashes[pick]
        return pick, np.cumsum(np.r_[False, h[1:] != h[:-1]]) if len(h) else np.empty(0, np.int64)

    def before(self, at: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Hash of the word before each place, and whether there is none."""
        begins = at == self.base[self.doc_of[at]] if len(at) else np.empty(0, bool)
        return np.where(begins, np.uint64(0), self.words[at - 1]) if len(at) else np.empty(0, np.uint64), begins

    def text(self, at: int, words: int) -> bytes:
        """Words from a place on, a blank after each."""
        doc = int(self.doc_of[at])
        if self._split[0] != doc:
            self._split = doc, words_of(self.raws[doc])
        first = at - int(self.base[doc])
        return b" ".join(self._split[1][first : first + words]) + b" "

    def suffixes(self, at: np.ndarray, of: np.ndarray, starts: np.ndarray, whole: bool = False):
        """Places and lengths of the suffixes in order, the number of each one's text, and the texts.

        ``at`` has the marked places in order, ``of`` the number of each one's distinct window and
        ``starts`` flags those.  A suffix ends with the windows before the next start, or, if
        ``whole``, with the last marked window of its run.
        """
        if not len(at):
            return at, at, at, []
        fresh = np.r_[True, (at[1:] != at[:-1] + 1) | (self.doc_of[at[1:]] != self.doc_of[at[:-1]])]
        begin = np.flatnonzero(starts[of] | fresh)
        if whole:
            runs = np.r_[np.flatnonzero(fresh), len(at)]
            end = runs[np.searchsorted(runs, begin, side="right")]
        else:
            end = np.r_[begin[1:], len(at)]
        length = end - begin + self.window - 1
        known: dict[bytes, int] = {}
        which = np.fromiter((known.setdefault(self.text(p, n), len(known)) for p, n in zip(at[begin].tolist(), length.tolist())), np.int64, len(begin))
        return at[begin], length, which, list(known)

    def least(self, at: np.ndarray, which: np.ndarray, n: int) -> np.ndarray:
        """Least doc_id of each distinct text."""
        out = np.full(n, NO_ID)
        np.minimum.at(out, which, self.ids[self.doc_of[at]] if len(at) else np.empty(0, np.int64))
        return out


def _spread(df: DataFrame, n: int) -> DataFrame:
    return df.repartition(max(1, min(n, MOST_TASKS)))


def write_blocks(docs: DataFrame, scratch: Scratch, text_column: str) -> DataFrame:
    """Block files of all columns of ``docs``; manifest: block (number), path, n_words."""
    folder, where = scratch.folder("blocks"), docs.columns.index(text_column)

    def run(batches):
        held, size, words, part, made = [], 0, 0, TaskContext.get().partitionId(), 0

        def flush():
            sink = pa.BufferOutputStream()
            with pa.ipc.new_stream(sink, held[0].schema, options=pa.ipc.IpcWriteOptions(compression="zstd")) as out:
                for b in held:
                    out.write_batch(b)
            path = write_whole(folder, f"block-{part:06d}", [sink.getvalue()])
            return pa.RecordBatch.from_pydict({"block": pa.array([part << 32 | made], pa.int64()), "path": [path], "n_words": pa.array([words], pa.int64())})

        for batch in batches:
            held.append(batch)
            raws = raw_texts(batch.column(where))
            size += sum(map(len, raws))
            words += sum(len(r.split()) for r in raws)
            if size > BLOCK_BYTES:
                yield flush()
                held, size, words, made = [], 0, 0, made + 1
        if held:
            yield flush()

    return scratch.save(docs.mapInArrow(run, "block long, path string, n_words long"), "blocks")


def _by_key(batches, key: int):
    """Rows of whole keys from sorted batches: (key, list of rows as tuples)."""
    at, rows = None, []
    for batch in batches:
        columns = [c.to_pylist() for c in batch.columns]
        for row in zip(*columns):
            if row[key] != at and rows:
                yield at, rows
                rows = []
            at = row[key]
            rows.append(row)
    if rows:
        yield at, rows


#: Parts of what is known of a block, in the order in which they are read.
PATH, MARKS, PLACES, STARTS, CUTS, DEPTHS = range(6)
SAMPLE = -1
_PARTS = "block long, kind int, part int, bits binary, hits long"


def _part(block, kind: int, part: int, bits: bytes, hits: int = 0) -> pa.RecordBatch:
    return pa.RecordBatch.from_pydict({"block": pa.array([block], pa.int64()), "kind": pa.array([kind], pa.int32()), "part": pa.array([part], pa.int32()), "bits": pa.array([bits], pa.binary()), "hits": pa.array([hits], pa.int64())})


def _flags(flags: np.ndarray) -> bytes:
    return len(flags).to_bytes(8, "little") + np.packbits(flags).tobytes()


class RepeatedPassages:
    """Finds words that a window shares with a document of smaller doc_id, and cuts them.

    Null texts have no words.  A null doc_id is never the smaller one; rows with equal ids don't cut
    each other.  Texts shorter than a window lose nothing.  Every input row gives one output row; an
    empty table gives none.
    """

    def __init__(self, docs: DataFrame, window: int = 13, id_column: str = "doc_id", text_column: str = "text"):
        self.docs, self.window, self.id_column, self.text_column = docs, window, id_column, text_column
        self.scratch = Scratch(docs.sparkSession, "passages")
        short_batches(docs.sparkSession)
        self._find()

    def _find(self) -> None:
        scratch, window, open_block = self.scratch, self.window, _opener(self.window, self.id_column, self.text_column)
        self.blocks = write_blocks(self.docs, scratch, self.text_column)
        self.n_blocks, n_words = self.blocks.agg(F.count("*"), F.coalesce(F.sum("n_words"), F.lit(0))).first()
        paths = self.blocks.select("block", F.lit(PATH).alias("kind"), F.lit(0).alias("part"), F.col("path").cast("binary").alias("bits"), F.lit(0).cast("long").alias("hits"))
        bits = min(63, max(n_words, 2).bit_length() + 8)
        range_bits = max(4, (n_words // RANGE_WINDOWS).bit_length())
        ranges = 1 << range_bits

        def deal_hashes(batches):
            fresh_worker()
            for batch in batches:
                for number, path in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist()):
                    block = open_block(path)
                    values, times = _runs(np.sort(block.short(bits)))
                    parts, cuts = _ranged(values, bits, range_bits)
                    low = values & np.uint64((1 << bits - range_bits) - 1)
                    yield pa.RecordBatch.from_pydict({
                        "range": pa.array(parts, pa.int32()), "block": pa.array([number] * len(parts), pa.int64()),
                        "values": pa.array([pack_gaps(low[p]) for p in cuts], pa.binary()), "flags": pa.array([np.packbits(times[p] > 1).tobytes() for p in cuts], pa.binary()),
                    })

        def mark(batches):
            fresh_worker()
            for key, rows in _by_key(batches, 0):
                values = [unpack_gaps(r[2]) for r in rows]
                ranked = np.sort(np.concatenate(values))
                twice = [v[np.unpackbits(np.frombuffer(r[3], np.uint8))[: len(v)].astype(bool)] for v, r in zip(values, rows)]
                shared, _ = _runs(np.sort(np.concatenate([ranked[1:][ranked[1:] == ranked[:-1]], *twice])))
                del ranked
                for v, r in zip(values, rows):
                    hit = shared[np.minimum(np.searchsorted(shared, v), len(shared) - 1)] == v if len(shared) else np.zeros(len(v), bool)
                    yield _part(r[1], MARKS, key, _flags(hit), int(hit.sum()))

        dealt = _spread(self.blocks.select("block", "path"), self.n_blocks).mapInArrow(deal_hashes, "range int, block long, values binary, flags binary")
        marks = scratch.save(dealt.repartition(ranges, "range").sortWithinPartitions("range").mapInArrow(mark, _PARTS), "marks")
        hits = marks.agg(F.coalesce(F.sum("hits"), F.lit(0))).first()[0]
        folder = scratch.folder("places")
        threshold = np.uint64(int(min(1.0, SAMPLED / max(hits, 1)) * ((1 << 40) - 1)))

        def deal_lefts(batches):
            fresh_worker()
            for number, rows in _by_key(batches, 0):
                block = open_block(_path(rows))
                pick, of = block.marked(bits, _bits(rows, MARKS))
                first = np.flatnonzero(np.r_[True, of[1:] != of[:-1]]) if len(pick) else np.empty(0, np.int64)
                h, back = block.hashes[pick[first]], np.argsort(pick)
                told = write_whole(folder, f"places-{number:016x}", [_packed(block.counts.astype(np.int32), block.at[pick[back]].astype(np.int32), of[back].astype(np.int32), h % np.uint64(ANCHORS) == 0)])
                yield _left(number % ranges, number, PLACES, told.encode())
                if not len(pick):
                    continue
                left, begins = block.before(block.at[pick])
                low, high = np.minimum.reduceat(left, first), np.maximum.reduceat(left, first)
                many = (low != high) | np.logical_or.reduceat(begins, first)
                parts, cuts = _ranged(h, 64, range_bits)
                yield pa.RecordBatch.from_pydict({
                    "range": pa.array(parts, pa.int32()), "block": pa.array([number] * len(parts), pa.int64()), "kind": pa.array([STARTS] * len(parts), pa.int32()),
                    "values": pa.array([pack_gaps(h[p]) for p in cuts], pa.binary()), "lefts": pa.array([low[p].tobytes() for p in cuts], pa.binary()),
                    "flags": pa.array([np.packbits(many[p]).tobytes() for p in cuts], pa.binary()),
                })
                drawn = pick[first][(h & np.uint64((1 << 40) - 1)) < threshold]
                if len(drawn):
                    yield _left(number % ranges, number, SAMPLE, b"\n".join(block.text(p, window) for p in np.sort(block.at[drawn]).tolist()))

        def choose_starts(batches):
            fresh_worker()
            for key, rows in _by_key(batches, 0):
                for r in rows:
                    if r[2] != STARTS:
                        yield _part(r[1], r[2], 0, r[3])
                rows = [r for r in rows if r[2] == STARTS]
                if not rows:
                    continue
                values = [unpack_gaps(r[3]) for r in rows]
                h, left = np.concatenate(values), np.concatenate([np.frombuffer(r[4], np.uint64) for r in rows])
                many = np.concatenate([np.unpackbits(np.frombuffer(r[5], np.uint8))[: len(v)].astype(bool) for v, r in zip(values, rows)])
                order, distinct, times = tallied(h)
                first = np.cumsum(times) - times
                start = (np.minimum.reduceat(left[order], first) != np.maximum.reduceat(left[order], first)) | np.logical_or.reduceat(many[order], first)
                flags = np.empty(len(h), bool)
                flags[order] = np.repeat(start, times)
                for r, own in zip(rows, np.split(flags, np.cumsum(list(map(len, values)))[:-1])):
                    yield _part(r[1], STARTS, key, _flags(own), int(own.sum()))

        lefts = self._by_block(paths.unionByName(marks)).mapInArrow(deal_lefts, "range int, block long, kind int, values binary, lefts binary, flags binary")
        starts = scratch.save(lefts.repartition(ranges, "range").sortWithinPartitions("range").mapInArrow(choose_starts, _PARTS), "starts")
        scratch.drop(marks)
        sample = [x for r in starts.where(f"kind = {SAMPLE}").select("bits").collect() for x in bytes(r.bits).split(b"\n")]  # about SAMPLED windows at most
        self.starts = paths.unionByName(starts.where(f"kind <> {SAMPLE}"))
        size = sum(map(len, sample)) / max(len(sample), 1) / window * hits  # bytes of marked text, each place once in a block
        self.bounds = bounds = prefixes(sample, 1 + int(size * 1.5) // GROUP_BYTES)
        groups = len(bounds) + 1

        def deal_suffixes(batches):
            fresh_worker()
            for number, rows in _by_key(batches, 0):
                counts, marked, of, anchors = _unpacked(_path(rows, PLACES))
                block = open_block(_path(rows), counts.astype(np.int64))
                at, length, which, texts = block.suffixes(marked.astype(np.int64), of, _bits(rows, STARTS) | anchors)
                least, dealt = block.least(at, which, len(texts)), list(_grouped(texts, bounds))
                parts = [np.array([k for k, own in dealt], np.int64), np.array([len(own) for k, own in dealt], np.int64), np.concatenate([own for _, own in dealt] or [np.empty(0, np.int64)])]
                told = write_whole(folder, f"cuts-{number:016x}", [_packed(counts, at, length, which, least, *parts)])
                yield pa.RecordBatch.from_pydict({"group": pa.array([number % groups], pa.int32()), "block": pa.array([number], pa.int64()), "texts": pa.array([told.encode()], pa.binary()), "least": pa.array([None], pa.binary())})
                for k, own in dealt:
                    yield pa.RecordBatch.from_pydict({
                        "group": pa.array([k], pa.int32()), "block": pa.array([number], pa.int64()),
                        "texts": pa.array([b"\n".join(texts[i] for i in own)], pa.binary()), "least": pa.array([least[own].tobytes()], pa.binary()),
                    })

        def measure(batches):
            fresh_worker()
            for key, rows in _by_key(batches, 0):
                for r in rows:
                    if r[3] is None:
                        yield _part(r[1], CUTS, 0, r[2])
                rows = [r for r in rows if r[3] is not None]
                leaves = [(t, d, k) for k, r in enumerate(rows) for t, d in zip(r[2].split(b"\n"), np.frombuffer(r[3], np.int64).tolist())]
                order = sorted(range(len(leaves)), key=leaves.__getitem__)
                depth = np.zeros(len(leaves), np.int32)
                depth[order] = deepest([leaves[i][:2] for i in order], window)
                sizes = np.bincount([x[2] for x in leaves], minlength=len(rows))
                for r, own in zip(rows, np.split(depth, np.cumsum(sizes)[:-1])):
                    yield _part(r[1], DEPTHS, key, own.tobytes(), int((own > 0).sum()))

        suffixes = self._by_block(self.starts).mapInArrow(deal_suffixes, "group int, block long, texts binary, least binary")
        depths = scratch.save(suffixes.repartition(min(groups, MOST_TASKS), "group").sortWithinPartitions("group").mapInArrow(measure, _PARTS), "depths")
        self.cuts = paths.unionByName(depths)

    def _by_block(self, parts: DataFrame) -> DataFrame:
        n = max(1, min(self.n_blocks, MOST_TASKS))
        return parts.select("block", "kind", "part", "bits").repartition(n, "block").sortWithinPartitions("block", "kind", "part")

    def _cut(self, emit, schema) -> DataFrame:
        """Run ``emit(block, removed)`` for every block; ``removed`` flags words."""
        open_block = _opener(self.window, self.id_column, self.text_column)

        def run(batches):
            fresh_worker()
            for _, rows in _by_key(batches, 0):
                counts, at, length, which, least, groups, sizes, order = _unpacked(_path(rows, CUTS))
                block, told = open_block(_path(rows), counts.astype(np.int64)), {r[2]: r[3] for r in rows if r[1] == DEPTHS}
                depth = np.zeros(len(least), np.int64)
                for k, own in zip(groups.tolist(), np.split(order, np.cumsum(sizes)[:-1])):
                    depth[own] = np.frombuffer(told[k], np.int32)
                ids = block.ids[block.doc_of[at]] if len(at) else np.empty(0, np.int64)
                reach = np.where(ids > least[which], length, depth[which])  # a place after the block's first shares all of the suffix
                n = int(counts.sum()) + 1
                steps = np.bincount(at, weights=reach > 0, minlength=n) - np.bincount(at + reach, weights=reach > 0, minlength=n)
                yield from emit(block, np.cumsum(steps)[:-1] > 0.5)

        return self._by_block(self.cuts).mapInArrow(run, schema)

    def repeats(self) -> DataFrame:
        """Maximal repeats of ``window`` words or more: passage (words joined by one space), n_words,
        places, first_doc_id.  A repeat can't be made longer at either end without losing a place.

        Here a suffix goes on to the end of its run of repeated windows, so that the work is that of
        the run's length for each start in it; the cuts do not need this.  Null doc_ids come last.
        """
        bounds, window, open_block = self.bounds, self.window, _opener(self.window, self.id_column, self.text_column)

        def deal(batches):
            fresh_worker()
            for number, rows in _by_key(batches, 0):
                counts, marked, of, _ = _unpacked(_path(rows, PLACES))
                block = open_block(_path(rows))
                at, _, which, texts = block.suffixes(marked.astype(np.int64), of, _bits(rows, STARTS), whole=True)
                if not len(at):
                    continue
                least, places = block.least(at, which, len(texts)), np.bincount(which, minlength=len(texts))
                left, begins = block.before(at)
                left = (left >> np.uint64(1)).astype(np.int64)
                low, high, none = np.full(len(texts), NO_ID), np.zeros(len(texts), np.int64), np.zeros(len(texts), bool)
                np.minimum.at(low, which, left)
                np.maximum.at(high, which, left)
                none[which[begins]] = True
                left = np.where((low != high) | none, -1, low)
                for k, own in _grouped(texts, bounds):
                    yield pa.RecordBatch.from_pydict({"group": pa.array([k], pa.int32()), "texts": pa.array([b"\n".join(texts[i] for i in own)], pa.binary()), "numbers": pa.array([np.stack([least[own], places[own], left[own]], axis=1).tobytes()], pa.binary())})

        def gather(batches):
            fresh_worker()
            for _, rows in _by_key(batches, 0):
                leaves = sorted((t, *n) for r in rows for t, n in zip(r[1].split(b"\n"), np.frombuffer(r[2], np.int64).reshape(-1, 3).tolist()))
                for text, depth, places, first in maximal_repeats(leaves, window):
                    yield pa.RecordBatch.from_pydict({"passage": [b" ".join(text.split(b" ")[:depth]).decode()], "n_words": pa.array([depth], pa.int32()), "places": pa.array([places], pa.int64()), "first_doc_id": pa.array([None if first == NO_ID else first], pa.int64())})

        suffixes = self._by_block(self.starts).mapInArrow(deal, "group int, texts binary, numbers binary")
        tasks = min(len(bounds) + 1, MOST_TASKS)
        return suffixes.repartition(tasks, "group").sortWithinPartitions("group").mapInArrow(gather, "passage string, n_words int, places long, first_doc_id long")

    def digests(self) -> DataFrame:
        """doc_id, n_words, n_removed, kept_sha256 (of the kept words joined by one space)."""

        def emit(block, removed):
            ends, gone = np.cumsum(block.counts), np.add.reduceat(np.r_[removed, False], np.r_[0, np.cumsum(block.counts)[:-1]].astype(np.int64), dtype=np.int64) * (block.counts > 0) if len(block.counts) else np.empty(0, np.int64)
            shas = [hashlib.sha256(kept).hexdigest() for kept in _kept(block, removed, ends, gone)]
            for lo in range(0, len(shas), 4096):
                own = slice(lo, lo + 4096)
                yield pa.RecordBatch.from_pydict({
                    "doc_id": block.table.column(id_column).combine_chunks().cast(pa.int64())[own], "n_words": pa.array(block.counts[own]),
                    "n_removed": pa.array(gone[own]), "kept_sha256": shas[own],
                })

        id_column = self.id_column
        return self._cut(emit, "doc_id long, n_words long, n_removed long, kept_sha256 string")

    def spans(self) -> DataFrame:
        """The cut passages: doc_id, first word (from 0), number of words."""

        def emit(block, removed):
            base = np.cumsum(block.counts) - block.counts
            inside = np.diff(np.r_[False, removed, False].astype(np.int8))
            begin, end = np.flatnonzero(inside == 1), np.flatnonzero(inside == -1)
            cuts = np.unique(np.r_[begin, base[(base > 0) & (base < len(removed))]])
            cuts = cuts[removed[cuts]] if len(cuts) else cuts
            stop = np.minimum(end[np.searchsorted(end, cuts, side="right")], np.cumsum(block.counts)[block.doc_of[cuts]]) if len(cuts) else cuts
            doc = block.doc_of[cuts] if len(cuts) else np.empty(0, np.int64)
            ids = block.table.column(id_column).combine_chunks().cast(pa.int64())
            yield pa.RecordBatch.from_pydict({"doc_id": ids.take(pa.array(doc)), "start": pa.array((cuts - base[doc]).astype(np.int64)), "length": pa.array((stop - cuts).astype(np.int64))})

        id_column = self.id_column
        return self._cut(emit, "doc_id long, start long, length long")

    def texts(self, count_column: str | None = None) -> DataFrame:
        """The input's rows and columns; a text that loses words becomes its kept words joined by one
        space, others stay as they are.  ``count_column`` gets the new number of characters."""
        schema, text_column = self.docs.schema, self.text_column

        def emit(block, removed):
            ends, gone = np.cumsum(block.counts), np.add.reduceat(np.r_[removed, False], np.r_[0, np.cumsum(block.counts)[:-1]].astype(np.int64), dtype=np.int64) * (block.counts > 0) if len(block.counts) else np.empty(0, np.int64)
            old = block.table.column(text_column).to_pylist()
            new = [o if not g else k.decode() for o, k, g in zip(old, _kept(block, removed, ends, gone), gone)]
            table = block.table.set_column(block.table.schema.get_field_index(text_column), text_column, pa.array(new, pa.string()))
            if count_column in table.schema.names:
                where = table.schema.get_field_index(count_column)
                was = table.column(count_column).to_pylist()
                table = table.set_column(where, table.schema.field(where), pa.array([w if not g else len(n) for w, n, g in zip(was, new, gone)], table.schema.field(where).type))
            yield from table.combine_chunks().to_batches(max_chunksize=1024)

        return self._cut(emit, T.StructType(schema.fields))


def _kept(block: Block, removed: np.ndarray, ends: np.ndarray, gone: np.ndarray):
    from itertools import compress

    for raw, end, n, g in zip(block.raws, ends, block.counts, gone):
        words = words_of(raw)
        yield b" ".join(compress(words, ~removed[end - n : end])) if g else b" ".join(words)


def _opener(window: int, id_column: str, text_column: str):
    return lambda path, counts=None: Block(path, window, id_column, text_column, counts)


def _path(rows, kind: int = PATH) -> str:
    return next(r[3] for r in rows if r[1] == kind).decode()


def _left(part: int, block: int, kind: int, values: bytes) -> pa.RecordBatch:
    return pa.RecordBatch.from_pydict({"range": pa.array([part], pa.int32()), "block": pa.array([block], pa.int64()), "kind": pa.array([kind], pa.int32()), "values": pa.array([values], pa.binary()), "lefts": pa.array([b""], pa.binary()), "flags": pa.array([b""], pa.binary())})


def _bits(rows, kind: int) -> np.ndarray:
    """Flags of all parts of one kind, in order of the part."""
    parts = [np.unpackbits(np.frombuffer(r[3], np.uint8, offset=8))[: int.from_bytes(r[3][:8], "little")] for r in rows if r[1] == kind]
    return np.concatenate(parts).astype(bool) if parts else np.empty(0, bool)


def _ranged(values: np.ndarray, bits: int, range_bits: int):
    """Ranges that sorted values of so many bits fall in, and the slice of each."""
    of = (values >> np.uint64(bits - range_bits)).astype(np.int64)
    first = np.flatnonzero(np.r_[True, of[1:] != of[:-1]]) if len(of) else np.empty(0, np.int64)
    return of[first].tolist(), [slice(a, b) for a, b in zip(first, np.r_[first[1:], len(of)])]


def _grouped(texts: list[bytes], bounds: list[bytes]):
    """Groups that the suffixes fall in, with the numbers of theirs in order."""
    if texts:
        group = np.fromiter((bisect_right(bounds, t) for t in texts), np.int64, len(texts))
        order = np.argsort(group, kind="stable")
        for own in np.split(order, np.flatnonzero(np.diff(group[order])) + 1):
            yield int(group[own[0]]), own
