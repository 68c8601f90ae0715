"""SimHash near-duplicates by a grid join on segment popcounts.

A fingerprint's 64 bits are cut into 32 segments of two bits.  The vector of their popcounts moves
by at most one per differing bit, so the Manhattan distance of two vectors is never above the
Hamming distance of the fingerprints.  Written in unary (popcount 0, 1, 2 as 00, 01, 11) the vector
fits 64 bits again and the Manhattan distance is the number of differing bits of the codes.

Two fingerprints at distance 3 or less have distance 1 or less on one half of the vector.  The grid
has a cell for each half vector; a fingerprint lies in its own cell and visits those one step up in
one coordinate.  Rows that meet in a cell are compared first by the whole vector's Manhattan
distance, then exactly.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..operators.components import connected_components
from ..sources.scratch import Scratch
from .common import fresh_worker, raw_texts, short_batches, words_of

SEED = 42
#: Cells up to this size are compared pair by pair; larger ones by growing components.
SMALL_CELL = 24
LOW_BITS = 0x5555555555555555


def shingle_hashes(raw: bytes, words: int) -> list[int]:
    """XXH64 of every run of ``words`` words, blanks between them made one space, A-Z lowered."""
    from xxhash import xxh64_intdigest as digest

    parts = words_of(raw.lower())
    if not parts:
        return []
    flat = b" ".join(parts)
    if len(parts) <= words:
        return [digest(flat, SEED)]
    stops, at = [], -1
    for p in parts:
        at += len(p) + 1
        stops.append(at)
    starts = [0, *[s + 1 for s in stops]]
    return [digest(flat[a:b], SEED) for a, b in zip(starts, stops[words - 1 :])]


def fingerprint(hashes: list[int]) -> int:
    """Bit i is set if it is set in more than half of the hashes; no hashes give zero."""
    if not hashes:
        return 0
    values, ones = np.array(hashes, dtype="<u8"), np.zeros(64, dtype=np.int64)
    for lo in range(0, len(values), 1 << 16):
        bits = np.unpackbits(values[lo : lo + (1 << 16)].view(np.uint8).reshape(-1, 8), axis=1, bitorder="little")
        ones += bits.sum(axis=0, dtype=np.uint32)
    return int(np.packbits(2 * ones > len(values), bitorder="little").view("<u8")[0])


def fingerprints(docs: DataFrame, words: int = 3, carry: tuple[str, ...] = ("doc_id",)) -> DataFrame:
    """The columns ``carry`` and ``fp`` (the 64 bits as a long) of every row; whole texts, null is empty."""
    short_batches(docs.sparkSession)
    picked = docs.select("text", *[F.col(f"`{c}`").alias(f"c{i}") for i, c in enumerate(carry)])

    def run(batches):
        fresh_worker()
        for batch in batches:
            fps = np.array([fingerprint(shingle_hashes(raw, words)) for raw in raw_texts(batch.column(0))], dtype=np.uint64)
            yield pa.RecordBatch.from_arrays([*batch.columns[1:], pa.array(fps.view(np.int64))], names=[*batch.schema.names[1:], "fp"])

    kinds = dict(picked.dtypes)
    out = picked.mapInArrow(run, ", ".join(f"c{i} {kinds[f'c{i}']}" for i in range(len(carry))) + ("," if carry else "") + " fp long")
    return out.toDF(*carry, "fp")


def unary(fp):
    """Popcount vector of the two-bit segments in unary, for a Column or a numpy array."""
    if isinstance(fp, np.ndarray):
        low, one = np.uint64(LOW_BITS), np.uint64(1)
        return ((fp | fp >> one) & low) | ((fp & fp >> one) & low) << one
    low, up = F.lit(LOW_BITS), F.shiftrightunsigned(fp, 1)
    return fp.bitwiseOR(up).bitwiseAND(low).bitwiseOR(F.shiftleft(fp.bitwiseAND(up).bitwiseAND(low), 1))


def grid(nodes: DataFrame) -> DataFrame:
    """Rows (half, cell, fp): each fingerprint in its own cell and in those one step up."""
    code = unary(F.col("fp"))
    halves = F.array(F.struct(F.lit(0).alias("half"), F.shiftrightunsigned(code, 32).alias("own")), F.struct(F.lit(1).alias("half"), code.bitwiseAND(F.lit(0xFFFFFFFF)).alias("own")))
    rows = nodes.select("fp", F.inline(halves))
    bit = lambda d: F.expr(f"case when (own >> (2 * {d})) & 1 = 0 then 1L << (2 * {d}) when (own >> (2 * {d})) & 2 = 0 then 2L << (2 * {d}) else 0L end")
    cells = F.array_distinct(F.array(F.col("own"), *[F.col("own").bitwiseOR(bit(d)) for d in range(16)]))
    return rows.select("half", F.explode(cells).alias("cell"), "fp")


def _near(a: np.ndarray, b: np.ndarray, radius: int) -> np.ndarray:
    """Manhattan bound on the popcount vectors, then the exact distance."""
    near = np.bitwise_count(unary(a) ^ unary(b)) <= radius
    if near.any():
        where = np.flatnonzero(near)
        near[where] = np.bitwise_count(a[where] ^ b[where]) <= radius
    return near


def _grow(cell: np.ndarray, radius: int):
    """Spanning links of one large cell: each found member leaves the pool that later ones search."""
    pool, links = np.unique(cell), []
    while len(pool):
        queue, pool = [pool[0]], pool[1:]
        while queue and len(pool):
            at = queue.pop()
            near = _near(np.full(len(pool), at), pool, radius)
            if near.any():
                found = pool[near]
                links += [(np.full(len(found), at), found)]
                queue += list(found)
                pool = pool[~near]
    return links


def cell_links(cells: np.ndarray, fps: np.ndarray, radius: int) -> tuple[np.ndarray, np.ndarray]:
    """Links among the rows of whole cells, rows sorted by cell: every pair of a small cell, and for
    a large one as many as keep its components."""
    n, out = len(cells), []
    if n < 2:
        return np.empty(0, np.uint64), np.empty(0, np.uint64)
    first = np.flatnonzero(np.r_[True, cells[1:] != cells[:-1]])
    sizes = np.diff(np.r_[first, n])
    for lo, size in zip(first[sizes > SMALL_CELL], sizes[sizes > SMALL_CELL]):
        out += _grow(fps[lo : lo + size], radius)
    left = np.repeat(sizes, sizes) - (np.arange(n) - np.repeat(first, sizes)) - 1  # rows of the cell after this one
    left[np.repeat(sizes > SMALL_CELL, sizes)] = 0
    at = np.flatnonzero(left)
    step = 1
    while len(at := at[left[at] >= step]):
        a, b = fps[at], fps[at + step]
        near = _near(a, b, radius) & (a != b)
        out.append((a[near], b[near]))
        step += 1
    if not out:
        return np.empty(0, np.uint64), np.empty(0, np.uint64)
    return np.concatenate([x for x, _ in out]), np.concatenate([y for _, y in out])


def near_links(nodes: DataFrame, radius: int = 3) -> DataFrame:
    """Links (a, b) between distinct fingerprints at Hamming distance ``radius`` or less, enough of
    them to connect all that are linked.  ``nodes`` has distinct ``fp``."""
    if not 0 <= radius <= 3:
        raise ValueError("the grid holds for a distance of 0 to 3")

    def run(batches):
        held = [np.empty(0, np.int64), np.empty(0, np.uint64)]
        for batch in batches:
            keys = batch.column(0).to_numpy(zero_copy_only=False)
            now = [np.concatenate([held[0], keys]), np.concatenate([held[1], batch.column(1).to_numpy(zero_copy_only=False).view(np.uint64)])]
            others = np.flatnonzero(now[0] != now[0][-1])
            whole = int(others[-1]) + 1 if len(others) else 0  # the last cell may go on in the next batch
            a, b = cell_links(now[0][:whole], now[1][:whole], radius)
            held = [now[0][whole:], now[1][whole:]]
            if len(a):
                yield pa.RecordBatch.from_pydict({"a": a.view(np.int64), "b": b.view(np.int64)})
        a, b = cell_links(*held, radius)
        if len(a):
            yield pa.RecordBatch.from_pydict({"a": a.view(np.int64), "b": b.view(np.int64)})

    keyed = grid(nodes).select((F.col("half") * F.lit(1 << 32) + F.col("cell")).alias("key"), "fp")
    return keyed.repartition("key").sortWithinPartitions("key").mapInArrow(run, "a long, b long")


def near_components(prints: DataFrame, scratch: Scratch, radius: int = 3) -> DataFrame:
    """(fp, first, members) of every distinct fingerprint.

    ``prints`` has fp and ``who``, which can be ordered.  Copies share a fingerprint and are one node,
    so their number makes no pairs.  ``first`` is the least ``who`` that links reach.
    """
    nodes = scratch.save(prints.groupBy("fp").agg(F.min("who").alias("least"), F.count("*").alias("copies")), "nodes")
    links = scratch.save(near_links(nodes.select("fp"), radius).select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).distinct(), "links", few=True)
    labels = scratch.save(connected_components(links, scratch).select(F.col("node").alias("fp"), "label"), "labels", few=True)
    linked = scratch.save(nodes.join(labels, "fp"), "linked", few=True)
    least = linked.groupBy("label").agg(F.min("least").alias("first"), F.sum("copies").alias("members"))
    grouped = linked.join(least, "label").select("fp", "first", "members")
    alone = nodes.join(labels, "fp", "left_anti").select("fp", F.col("least").alias("first"), F.col("copies").alias("members"))
    return scratch.save(grouped.unionByName(alone), "components")


def near_duplicates(docs: DataFrame, words: int = 3, radius: int = 3) -> DataFrame:
    """doc_id, fingerprint (16 hex digits), component_id and the component's number of rows.

    Null texts are empty; an empty text has fingerprint zero and is linked like any other.  Repeated
    rows and ids give a row each.  Null doc_ids are never a component's id unless there is no other.
    """
    scratch = Scratch(docs.sparkSession, "simhash")
    prints = scratch.save(fingerprints(docs, words).select(F.col("doc_id").cast("long").alias("doc_id"), "fp"), "prints")
    grouped = near_components(prints.withColumn("who", F.col("doc_id")), scratch, radius)
    return prints.join(grouped, "fp").select("doc_id", F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), F.col("first").alias("component_id"), "members")


def keep_one(docs: DataFrame, words: int = 5, radius: int = 3) -> DataFrame:
    """The rows of ``docs`` that come first in their group of near copies, with all their columns.

    First is the smallest doc_id, null last; of rows with equal ids one stays.
    """
    scratch, columns = Scratch(docs.sparkSession, "simhash"), docs.columns
    rows = fingerprints(docs, words, tuple(columns)).toDF(*[f"c{i}" for i in range(len(columns))], "fp")
    rows = scratch.save(rows.withColumn("row", F.monotonically_increasing_id()), "rows")  # numbered once, as written
    known = F.col(f"c{columns.index('doc_id')}").cast("long")
    prints = rows.select("fp", "row", F.struct(known.isNull().alias("none"), known.alias("id"), "row").alias("who"))
    gone = prints.join(near_components(prints, scratch, radius), "fp").where("first.row <> row").select("row")
    kept = rows.join(scratch.save(gone, "gone"), "row", "left_anti")
    return kept.select(*[F.col(f"c{i}").alias(c) for i, c in enumerate(columns)])
