"""Near copies by exact Jaccard similarity of word shingles, 0.8 or more: SimHash by the grid join of
``simhash``, an exact check, and a join by shingles for what fingerprints can't find.

First fingerprints of the shingles meet in the grid of half popcount vectors and pass the Manhattan
bound and the exact distance of 3 bits, as in ``simhash``; linked texts are then held against each
other by their sets.  A fingerprint of 64 bits can't tell 0.8 from less, so groups that are still
apart go on with the whole set of
shingle hashes, a sparse vector of 2**64 bits.  It is cut into 256 segments, more for long texts, whose popcounts are
the embedding; the Manhattan distance of two popcount vectors is never above the number of differing
bits, and similarity 0.8 bounds that number by a ninth of both sizes.  No grid has cells that wide,
so rows of different groups meet by shingles: two sets that are similar enough share one among the first fifth
(and one more) of each, in any order that is the same for all; the order puts shingles that are
common in a sample last, which changes only how many rows meet.  Rows that meet pass the bounds by
size, place and Manhattan distance, and those left are intersected in full.

Rows with equal sets are one node.  After the grid each node is held against one hub of another label at each shingle, then
against a few others as long as that joins much, so that a large group of near copies gets one label in
nearly linear work; then only nodes of different labels are compared.  The texts are not copied: rows are known by hashes of their columns.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..operators.components import connected_components
from ..sources.scratch import Scratch
from .common import fresh_worker, raw_texts, short_batches
from .simhash import fingerprint, near_links, shingle_hashes

#: Similarity as a fraction (fixed value).
UP, DOWN = 4, 5
#: Texts sampled for the order of shingles, times in the sample that make one common, and how many such are held.
SAMPLE, COMMON_TIMES, COMMON = 8192, 4, 65_536
#: Candidates made at once by a worker; nodes that each is held against in a turn; pairs for each row of
#: the shared shingles that need no further turn.
CHUNK, NEXT, EASY = 1 << 18, 16, 2
#: Pairs at a token above which they are bounded where they meet, and rows of a part there.
HOT, CELL = 4096, 1024
#: Rows (one or two numbers each) of a written table up to which a join sends it to every task instead
#: of dealing the texts or shingles by key.
BROADCAST_ROWS = 1_000_000
#: Nodes at a token up to which all pairs are looked at before any goes on.
LOOK = 64
#: Least number of parts of the hash space whose shingles are counted, as a power of two.
SEGMENT_BITS = 8


def shingle_set(raw: bytes, words: int) -> np.ndarray:
    """Distinct shingle hashes in ascending order."""
    return np.unique(np.array(shingle_hashes(raw, words), dtype=np.uint64))


def similar(shared, a, b):
    """Whether ``shared`` elements of sets of sizes a and b make the similarity; in whole numbers."""
    return (UP + DOWN) * shared >= UP * (a + b)


def prefix(found: np.ndarray, common: np.ndarray, times: np.ndarray) -> np.ndarray:
    """The first elements of a set of which any similar set shares one."""
    n = len(found)
    if not n:
        return found
    rank = np.zeros(n, np.int64)
    if len(common):
        at = np.minimum(np.searchsorted(common, found), len(common) - 1)
        rank = np.where(common[at] == found, times[at], 0)
    return found[np.lexsort((found, rank))][: n - (UP * n + DOWN - 1) // DOWN + 1]


def common_shingles(docs: DataFrame, words: int) -> tuple[np.ndarray, np.ndarray]:
    """Shingles that are common in a sample of the texts, ascending, and how often they are there."""
    every = max(1, docs.count() // SAMPLE)
    sample = docs.where(F.pmod(F.xxhash64("text"), F.lit(every)) == 0).select("text")

    def run(batches):
        for batch in batches:
            sets = [shingle_set(raw, words) for raw in raw_texts(batch.column(0))]
            yield pa.RecordBatch.from_pydict({"token": pa.array(np.concatenate(sets or [np.empty(0, np.uint64)]).view(np.int64))})

    many = sample.mapInArrow(run, "token long").groupBy("token").agg(F.count("*").alias("c")).where(F.col("c") >= COMMON_TIMES)
    top = many.orderBy(F.desc("c"), "token").limit(COMMON).toPandas()
    token, times = top["token"].to_numpy(np.int64).view(np.uint64), top["c"].to_numpy(np.int64)
    order = np.argsort(token)
    return token[order], times[order]


def _whole_groups(batches, columns: int):
    """Arrays of the columns with whole groups of equal first column, rows sorted by it."""
    held = None
    for batch in batches:
        now = [batch.column(k).to_numpy(zero_copy_only=False) for k in range(columns)]
        held = now if held is None else [np.concatenate(x) for x in zip(held, now)]
        others = np.flatnonzero(held[0] != held[0][-1]) if len(held[0]) else []
        if len(others):
            whole = int(others[-1]) + 1
            yield [x[:whole] for x in held]
            held = [x[whole:] for x in held]
    if held is not None and len(held[0]):
        yield held


def _allowed(n, pos, a, b):
    """Whether sizes and places of a shared element leave room for the similarity."""
    room = np.minimum(pos[a], pos[b]) + 1 + np.minimum(n[a] - pos[a], n[b] - pos[b]) - 1
    return similar(np.minimum(room, np.minimum(n[a], n[b])), n[a], n[b])


def _pairs(node, a, b):
    return pa.RecordBatch.from_pydict({"a": pa.array(np.minimum(node[a], node[b])), "b": pa.array(np.maximum(node[a], node[b]))})


def small(table: DataFrame) -> DataFrame:
    """A written table, to be broadcast if its count allows."""
    return F.broadcast(table) if table.count() <= BROADCAST_ROWS else table


def shared_rows(rows: DataFrame) -> DataFrame:
    """Rows (token, node, n, pos) that meet another at their token which sizes and places allow; where more
    than ``LOOK`` meet, all of them."""

    def run(batches):
        for token, node, n, pos in _whole_groups(batches, 4):
            new = np.r_[True, token[1:] != token[:-1]]
            first = np.flatnonzero(new)
            size = np.repeat(m := np.diff(np.r_[first, len(token)]), m)
            keep = size > LOOK
            left = np.where(keep, 0, _ends(new) - np.arange(len(token)) - 1)  # rows of the group after this one
            at, step = np.flatnonzero(left), 1
            while len(at := at[left[at] >= step]):
                a = at[_allowed(n, pos, at, at + step)]
                keep[a] = keep[a + step] = True
                step += 1
            if keep.any():
                yield pa.RecordBatch.from_pydict({"token": token[keep], "node": node[keep], "n": n[keep], "pos": pos[keep]})

    return rows.repartition("token").sortWithinPartitions("token").mapInArrow(run, "token long, node long, n int, pos int")


def fingerprint_pairs(nodes: DataFrame, scratch: Scratch) -> DataFrame:
    """Candidates (a, b) at 3 or fewer differing bits by the grid; ``nodes`` has node and fp.  The first node of a
    fingerprint stands for it, and the others of that fingerprint are held against the first."""
    firsts = scratch.save(nodes.groupBy("fp").agg(F.min("node").alias("first")), "firsts", few=True)
    links = near_links(firsts.select("fp")).toDF("fa", "fb").distinct()
    met = links.join(firsts.toDF("fa", "a"), "fa").join(firsts.toDF("fb", "b"), "fb").select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b"))
    same = nodes.join(firsts, "fp").where("node <> first").select(F.col("first").alias("a"), F.col("node").alias("b"))
    return met.distinct().unionByName(same)


def stars(shared: DataFrame) -> DataFrame:
    """Candidates (a, b): at each token every node with the least one, if their labels differ."""
    hubs = shared.groupBy("token").agg(F.min(F.struct("node", "n", "pos", "label")).alias("hub"))
    n, pos, m, at = F.col("n"), F.col("pos"), F.col("hub.n"), F.col("hub.pos")
    room = F.least(F.least(pos, at) + F.least(n - pos, m - at), n, m)
    met = shared.join(hubs, "token").where((F.col("hub.label") != F.col("label")) & ((UP + DOWN) * room >= UP * (n + m)))
    return met.select(F.col("hub.node").alias("a"), F.col("node").alias("b")).distinct()


def neighbours(shared: DataFrame, turn: int) -> DataFrame:
    """Candidates (a, b) of different labels: each node with the next ``NEXT`` in a hashed order of those
    that choose the same token; a node chooses the one with most nodes that has several labels."""
    tokens = shared.groupBy("token").agg(F.count("*").alias("m"), F.min("label").alias("lo"), F.max("label").alias("hi")).where("lo <> hi")
    choice = F.max_by(F.struct("token", "label", "n", "pos"), F.struct("m", "token")).alias("at")
    homes = shared.join(tokens.select("token", "m"), "token").groupBy("node").agg(choice).select("at.*", "node", F.xxhash64(F.lit(turn), "node").alias("order"))

    def run(batches):
        for token, label, _, node, n, pos in _whole_groups(batches, 6):
            for step in range(1, NEXT + 1):
                a = np.flatnonzero(token[step:] == token[:-step])
                a = a[label[a] != label[a + step]]
                a = a[_allowed(n, pos, a, a + step)]
                if len(a):
                    yield _pairs(node, a, a + step)

    picked = homes.select("token", "label", "order", "node", "n", "pos")
    return picked.repartition("token").sortWithinPartitions("token", "order").mapInArrow(run, "a long, b long").distinct()


def weights(shared: DataFrame) -> DataFrame:
    """token, pairs: how many pairs of nodes of different labels meet at it."""
    parts = shared.select("token", "label").repartition("token").groupBy("token", "label").agg(F.count("*").cast("double").alias("c"))
    tokens = parts.groupBy("token").agg(F.sum("c").alias("c"), F.sum(F.col("c") * F.col("c")).alias("own"))
    return tokens.select("token", ((F.col("c") * F.col("c") - F.col("own")) / 2).alias("pairs"))


def _expanded(others: np.ndarray):
    """Row pairs (a, k-th later row of a) in bounded parts, for rows with ``others`` partners each."""
    at = np.flatnonzero(others)
    total = np.cumsum(others[at])
    for lo in range(0, int(total[-1]) if len(at) else 0, CHUNK):
        k = np.arange(lo, min(lo + CHUNK, int(total[-1])))
        i = np.searchsorted(total, k, side="right")
        yield at[i], k - (total[i] - others[at[i]])


def _ends(new: np.ndarray) -> np.ndarray:
    """Where the group of each row ends, from flags of first rows."""
    ends = np.r_[np.flatnonzero(new)[1:], len(new)]
    return np.repeat(ends, np.diff(np.r_[0, ends]))


def crossings(shared: DataFrame) -> DataFrame:
    """Candidates (a, b): all nodes that meet at a token and have different labels."""

    def run(batches):
        for token, label, node, n, pos in _whole_groups(batches, 5):
            new = np.r_[True, token[1:] != token[:-1]]
            own = _ends(new | np.r_[True, label[1:] != label[:-1]])
            for a, k in _expanded(_ends(new) - own):  # rows of the group with a later label
                b = own[a] + k
                keep = _allowed(n, pos, a, b)
                if keep.any():
                    yield _pairs(node, a[keep], b[keep])

    picked = shared.select("token", "label", "node", "n", "pos")
    return picked.repartition("token").sortWithinPartitions("token", "label").mapInArrow(run, "a long, b long").distinct()


def hot_crossings(shared: DataFrame, sketches: DataFrame) -> DataFrame:
    """The same for tokens at which very many nodes meet, less the pairs that the Manhattan distance rules out.

    A token's rows are dealt to parts; each two parts are a cell of bounded size, so that one token is
    the work of many tasks, and a pair leaves its cell only if its popcounts are near enough.
    """
    sized = shared.groupBy("token").agg(F.ceil(F.count("*") / CELL).cast("int").alias("parts"))
    rows = shared.join(sized, "token").join(sketches.select("node", "counts"), "node")
    rows = rows.withColumn("part", F.pmod(F.xxhash64("node"), F.col("parts")).cast("int")).withColumn("other", F.explode(F.expr("sequence(0, parts - 1)")))
    cell = F.xxhash64("token", F.least("part", "other"), F.greatest("part", "other"))
    rows = rows.select(cell.alias("cell"), "token", F.least("part", "other").alias("p"), F.greatest("part", "other").alias("q"), "label", "node", "n", "pos", "part", "counts")

    def run(batches):
        for cell, token, p, q, label, node, n, pos, part, counts in _whole_groups(batches, 10):
            grid = np.stack([coarse(c, 1 << SEGMENT_BITS) for c in counts]).astype(np.int16)
            differs = np.logical_or.reduce([x[1:] != x[:-1] for x in (cell, token, p, q)])
            new = np.r_[True, differs]
            own = _ends(new | np.r_[True, label[1:] != label[:-1]])
            for a, k in _expanded(_ends(new) - own):
                b = own[a] + k
                keep = _allowed(n, pos, a, b) & ((part[a] != part[b]) | (p[a] == q[a]))
                a, b = a[keep], b[keep]
                for lo in range(0, len(a), 1 << 12):
                    x, y = a[lo : lo + (1 << 12)], b[lo : lo + (1 << 12)]
                    near = within(np.abs(grid[x] - grid[y]).sum(axis=1, dtype=np.int64), n[x].astype(np.int64), n[y].astype(np.int64))
                    if near.any():
                        yield _pairs(node, x[near], y[near])

    return rows.repartition("cell").sortWithinPartitions("cell", "token", "p", "q", "label").mapInArrow(run, "a long, b long").distinct()


def popcounts(found: np.ndarray) -> bytes:
    """Shingles in each of equal parts of the hash space, 2**``SEGMENT_BITS`` or as many as leave about
    eight to a part; 255 stands for more too, which can only shorten a distance."""
    bits = max(SEGMENT_BITS, (len(found) >> 3).bit_length())
    return np.minimum(np.bincount((found >> np.uint64(64 - bits)).astype(np.int64), minlength=1 << bits), 255).astype(np.uint8).tobytes()


def coarse(counts: bytes, parts: int) -> np.ndarray:
    """Popcounts of fewer parts, each the sum of neighbours."""
    return np.minimum(np.frombuffer(counts, np.uint8).reshape(parts, -1).sum(axis=1, dtype=np.int64), 255)


def apart(x: bytes, y: bytes) -> int:
    """Manhattan distance of two popcount vectors at the coarser one's parts."""
    parts = min(len(x), len(y))
    return int(np.abs(coarse(x, parts) - coarse(y, parts)).sum())


def within(distance, a, b):
    """Whether sets of sizes a and b that differ in ``distance`` shingles at least may be similar."""
    return (UP + DOWN) * distance <= (DOWN - UP) * (a + b)


def _bounded(pairs: DataFrame, sketches: DataFrame, scratch: Scratch) -> DataFrame:
    """The pairs whose popcount vectors are near enough."""

    def run(batches):
        for batch in batches:
            n = [batch.column(k).to_numpy(zero_copy_only=False).astype(np.int64) for k in (2, 4)]
            keep = within(np.fromiter(map(apart, batch.column(3).to_pylist(), batch.column(5).to_pylist()), np.int64, batch.num_rows), *n)
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1)], names=["a", "b"]).filter(pa.array(keep, pa.bool_()))

    met = scratch.save(pairs.select(F.explode(F.array("a", "b")).alias("node")).distinct(), "met", few=True)
    own = scratch.save(sketches.join(small(met), "node", "left_semi").select("node", "n", "counts"), "own")
    both = pairs.join(own.toDF("a", "na", "pa"), "a").join(own.toDF("b", "nb", "pb"), "b")
    return both.select("a", "b", "na", "pa", "nb", "pb").mapInArrow(run, "a long, b long")


def verified(pairs: DataFrame, sketches: DataFrame, texts: DataFrame, words: int, scratch: Scratch) -> DataFrame:
    """The pairs whose sets are similar; ``sketches`` has node, n, counts, and ``texts`` what finds a
    text for given nodes."""

    def sets(batches):
        fresh_worker()
        for batch in batches:
            found = [shingle_set(raw, words).tobytes() for raw in raw_texts(batch.column(1))]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(found, pa.binary())], names=["node", "found"])

    def run(batches):
        for batch in batches:
            a, b = ([np.frombuffer(x, np.uint64) for x in batch.column(k).to_pylist()] for k in (2, 3))
            keep = [bool(similar(len(np.intersect1d(x, y, assume_unique=True)), len(x), len(y))) for x, y in zip(a, b)]
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1)], names=["a", "b"]).filter(pa.array(keep, pa.bool_()))

    left = scratch.save(_bounded(pairs, sketches, scratch), "bounded", few=True)
    met = scratch.save(left.select(F.explode(F.array("a", "b")).alias("node")).distinct(), "met", few=True)  # fewer than above
    held = scratch.save(texts(met).select("node", "text").mapInArrow(sets, "node long, found binary"), "sets")
    both = left.join(held.toDF("a", "fa"), "a").join(held.toDF("b", "fb"), "b").select("a", "b", "fa", "fb")
    links = scratch.save(both.mapInArrow(run, "a long, b long"), "links", few=True)
    for table in (left, met, held):
        scratch.drop(table)
    return links


def _row_keys(kinds: dict[str, str]) -> list:
    """Two hashes of all columns of a row, nulls told apart, as k1 and k2."""
    parts = []
    for c, kind in kinds.items():
        parts += [F.col(c).isNull(), F.to_json(F.struct(c)) if "map<" in kind or "variant" in kind else F.col(c)]
    return [F.xxhash64(*parts).alias("k1"), F.xxhash64(F.lit(1), *parts).alias("k2")]


def keep_one(docs: DataFrame, words: int = 5) -> DataFrame:
    """The rows of ``docs`` that come first in their group of near copies, with all their columns.

    First is the smallest doc_id, null last; of rows with equal ids one stays.  Null texts are empty,
    and texts without a word are copies of each other.  An empty table gives no rows.
    """
    import hashlib

    spark, columns = docs.sparkSession, docs.columns
    short_batches(spark)
    scratch = Scratch(spark, "near")
    common, times = common_shingles(docs, words)
    plain = docs.select(*[F.col(f"`{c}`").alias(f"c{i}") for i, c in enumerate(columns)])
    keyed = plain.select("*", *_row_keys(dict(plain.dtypes)))
    text, known = F.col(f"c{columns.index('text')}"), F.col(f"c{columns.index('doc_id')}").cast("long")

    def run(batches):
        fresh_worker()
        for batch in batches:
            found, fps = [], []
            for raw in raw_texts(batch.column(0)):
                hashes = shingle_hashes(raw, words)
                fps.append(fingerprint(hashes))
                found.append(np.unique(np.array(hashes, dtype=np.uint64)))
            sig = [hashlib.blake2b(x.tobytes(), digest_size=16).digest() for x in found]
            first = [prefix(x, common, times).view(np.int64) for x in found]
            new = [pa.array(sig, pa.binary()), pa.array([len(x) for x in found], pa.int32()), pa.array(first, pa.list_(pa.int64())), pa.array([popcounts(x) for x in found], pa.binary()), pa.array(np.array(fps, dtype=np.uint64).view(np.int64))]
            yield pa.RecordBatch.from_arrays([*batch.columns[1:], *new], names=[*batch.schema.names[1:], "sig", "n", "first", "counts", "fp"])

    rows = keyed.select(text.alias("t"), known.alias("id"), "k1", "k2").mapInArrow(run, "id long, k1 long, k2 long, sig binary, n int, first array<long>, counts binary, fp long")
    rows = scratch.save(rows.withColumn("row", F.monotonically_increasing_id()), "rows")  # numbered once, as written
    prints = rows.select("sig", "row", "k1", "k2", "fp", F.struct(F.col("id").isNull().alias("none"), "id", "row").alias("who"))
    nodes = scratch.save(prints.groupBy("sig").agg(F.min(F.struct("row", "k1", "k2", "fp")).alias("one"), F.min("who").alias("least")).select("sig", F.col("one.row").alias("node"), "one.k1", "one.k2", "one.fp", "least"), "nodes")
    of_node = rows.withColumnRenamed("row", "node").join(small(nodes.select("node")), "node", "left_semi")
    tokens = of_node.select("node", "n", F.posexplode("first").alias("pos", "token"))
    shared = scratch.save(shared_rows(tokens.select("token", "node", "n", "pos")), "shared", few=True)
    sketches = rows.select(F.col("row").alias("node"), "n", "counts")

    def texts(met: DataFrame) -> DataFrame:
        where = scratch.save(nodes.join(met, "node").select("node", "k1", F.col("k2").alias("k2_")), "where", few=True)
        return keyed.select(text.alias("text"), "k1", "k2").join(small(where), "k1").where("k2 = k2_").dropDuplicates(["node"])

    def labels_by(links: DataFrame) -> DataFrame:
        labels = scratch.save(connected_components(links, scratch), "labels", few=True)
        return shared.join(labels, "node", "left").withColumn("label", F.coalesce("label", "node"))

    near = verified(scratch.save(fingerprint_pairs(nodes.select("node", "fp"), scratch), "met", few=True), sketches, texts, words, scratch)
    labelled, pairs, turn, size = labels_by(near), 0, 0, shared.count()
    while True:  # hubs first: they join most of a large group in linear work
        met = neighbours(hot, turn) if turn else stars(labelled)
        near = near.unionByName(verified(scratch.save(met, "met", few=True), sketches, texts, words, scratch))
        labelled = labels_by(near)
        weighed = scratch.save(weights(labelled).where("pairs > 0"), "weights", few=True)
        hot = labelled.join(small(weighed.where(F.col("pairs") > HOT).select("token")), "token", "left_semi")
        before, pairs, turn = pairs, weighed.agg(F.coalesce(F.sum(F.when(F.col("pairs") > HOT, F.col("pairs"))), F.lit(0.0))).first()[0], turn + 1
        if pairs <= EASY * size or turn > 1 and pairs > 0.75 * before:
            break
    cool = labelled.join(small(weighed.where(F.col("pairs") <= HOT).select("token")), "token", "left_semi")
    far = verified(scratch.save(crossings(cool).unionByName(hot_crossings(hot, sketches)).distinct(), "crossings", few=True), sketches, texts, words, scratch)
    labels = scratch.save(connected_components(near.unionByName(far), scratch), "labels", few=True)
    linked = scratch.save(nodes.join(labels, "node").select("node", "label", "least"), "linked", few=True)
    least = linked.groupBy("label").agg(F.min("least").alias("all"))
    first = linked.join(least, "label").select("node", "all")
    heads = nodes.join(first, "node", "left").select("sig", F.coalesce("all", "least").alias("head"))
    # what happens to the rows of a key: none is a head, or one is and the others are its equals
    told = prints.join(heads, "sig").groupBy("k1", "k2").agg(F.max(F.col("head.row") == F.col("row")).alias("stays"), F.count("*").alias("times"))
    told = scratch.save(told.where("not stays or times > 1").select("k1", F.col("k2").alias("k2_"), "stays"), "told", few=True)
    for table in (rows, shared, nodes, linked):
        scratch.drop(table)
    told = small(told)
    kept = keyed.join(told, (keyed["k1"] == told["k1"]) & (F.col("k2") == F.col("k2_")), "left").drop(told["k1"]).where("stays is null or stays")
    once = kept.where("stays is null").unionByName(kept.where("stays").dropDuplicates(["k1", "k2"]))
    return once.select(*[F.col(f"c{i}").alias(c) for i, c in enumerate(columns)])
