"""Exact top-k inner products by best-first search in M-trees.

An inner product becomes a distance when every vector gets one more coordinate that brings it to
the length of the longest: then the nearest point has the greatest product.  A tree's pages hold
routing objects with covering radii and distances to their parent.  The search opens the page with
the least possible distance first; the stored distances rule out entries by the triangle inequality
before their own distance is worked out.  Bounds are floating point with a margin; scores are whole
numbers, compared exactly.
"""

from __future__ import annotations

import heapq
import io
import math

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..sources.files import read_whole, write_whole
from ..sources.scratch import Scratch
from .common import short_batches

#: Vectors of a tree, entries of a page, queries of a block, tasks that share the trees.
TREE_ROWS = 16_384
PAGE = 64
QUERY_BLOCK = 256
TREE_TASKS = 2_000
#: Components up to this size keep sums of products in 64 bits.
SMALL = 1 << 25


class MTree:
    """A tree over whole-number vectors of one dimension, all of length ``norm`` or less.

    Pages are numbered; page k's entries are rows ``first[k]`` to ``last[k]`` of the entry arrays.
    A leaf's entries are vectors, an inner page's are routing objects with a child page each.
    """

    def __init__(self, vectors: np.ndarray, ids: np.ndarray, norm: float):
        self.norm2 = float(norm) ** 2
        self.vectors, self.ids = vectors, ids
        points = vectors.astype(np.float64)
        self.extra = np.sqrt(np.maximum(self.norm2 - np.einsum("ij,ij->i", points, points), 0))
        self._points = np.column_stack([points, self.extra])
        self.pages: list[dict] = []
        self.order: list[np.ndarray] = []
        self._placed = 0
        self.root = self._page(np.arange(len(ids)), None) if len(ids) else -1
        self.vectors, self.ids = vectors[np.concatenate(self.order)] if self.order else vectors, ids[np.concatenate(self.order)] if self.order else ids
        del self._points, self.order, self.extra

    def _apart(self, rows: np.ndarray, at: np.ndarray) -> np.ndarray:
        return np.sqrt(((self._points[rows] - at) ** 2).sum(axis=1))

    def _page(self, rows: np.ndarray, parent: np.ndarray | None) -> int:
        if len(rows) <= PAGE:
            far = self._apart(rows, parent) if parent is not None else np.zeros(len(rows))
            self.pages.append({"leaf": True, "lo": self._placed, "hi": self._placed + len(rows), "to_parent": far})
            self.order.append(rows)
            self._placed += len(rows)
            return len(self.pages) - 1
        count = min(PAGE // 4, math.ceil(len(rows) / PAGE))
        centres = self._points[rows[np.linspace(0, len(rows) - 1, count).astype(int)]]
        to = np.stack([self._apart(rows, c) for c in centres])
        nearest = to.argmin(axis=0)
        parts = [rows[nearest == k] for k in range(count)]
        if max(map(len, parts)) == len(rows):  # copies of one vector: cut them anywhere
            parts = np.array_split(rows, count)
        entries = []
        for k, part in enumerate(parts):
            if len(part):
                radius = float(self._apart(part, centres[k]).max())
                entries.append((centres[k], radius, 0.0 if parent is None else float(np.sqrt(((centres[k] - parent) ** 2).sum())), self._page(part, centres[k])))
        self.pages.append({"leaf": False, "at": np.array([e[0] for e in entries]), "radius": np.array([e[1] for e in entries]), "to_parent": np.array([e[2] for e in entries]), "child": np.array([e[3] for e in entries])})
        return len(self.pages) - 1

    def search(self, query: np.ndarray, k: int, best: list[tuple[int, int]], skip: int | None = None) -> tuple[list[tuple[int, int]], int]:
        """Merge this tree's best into ``best``: at most k of (-score, id), in order.

        Rows with id ``skip`` take no part.  Also returns how many distances were worked out.
        """
        if self.root < 0:
            return best, 0
        q = np.append(query.astype(np.float64), 0.0)
        q2 = float(q @ q)
        margin = 1e-9 * (q2 + self.norm2) + 1e-6
        worked = 0

        def reach() -> float:
            """Distance past which no vector can reach the k-th score."""
            if len(best) < k:
                return math.inf
            return math.sqrt(max(q2 + self.norm2 + 2 * best[-1][0] + margin, 0)) + math.sqrt(margin)

        queue = [(0.0, self.root, 0.0, True)]
        while queue:
            least, number, above, is_root = heapq.heappop(queue)
            limit = reach()
            if least > limit:
                break
            page = self.pages[number]
            if page["leaf"]:
                rows = np.arange(page["lo"], page["hi"])
                if not is_root:
                    rows = rows[np.abs(page["to_parent"] - above) <= limit]
                if not len(rows):
                    continue
                worked += len(rows)
                scores, ids = self.vectors[rows] @ query, self.ids[rows]
                good = np.ones(len(rows), bool) if len(best) < k else scores >= -best[-1][0]
                if skip is not None:
                    good &= ids != skip
                if good.any():
                    best = sorted(best + [(-int(s), int(i)) for s, i in zip(scores[good], ids[good])])[:k]
                continue
            some = np.ones(len(page["child"]), bool) if is_root else np.abs(page["to_parent"] - above) - page["radius"] <= limit
            which = np.flatnonzero(some)
            if not len(which):
                continue
            worked += len(which)
            far = np.sqrt(((page["at"][which] - q) ** 2).sum(axis=1))
            for c, d, r in zip(page["child"][which], far, page["radius"][which]):
                if d - r <= limit:
                    heapq.heappush(queue, (max(d - r, 0.0), int(c), float(d), False))
        return best, worked

    def dump(self) -> bytes:
        out = {"vectors": self.vectors if self.vectors.dtype != object else np.array([[str(v) for v in r] for r in self.vectors]), "ids": self.ids, "norm2": self.norm2, "root": self.root, "n": len(self.pages)}
        for k, page in enumerate(self.pages):
            out |= {f"{k}.{name}": value for name, value in page.items()}
        sink = io.BytesIO()
        np.savez(sink, **out)
        return sink.getvalue()

    @classmethod
    def load(cls, blob: bytes) -> MTree:
        with np.load(io.BytesIO(blob), allow_pickle=False) as data:
            tree = cls.__new__(cls)
            vectors = data["vectors"]
            tree.vectors = vectors if vectors.dtype.kind == "i" else np.array([[int(v) for v in r] for r in vectors], dtype=object)
            tree.ids, tree.norm2, tree.root = data["ids"], float(data["norm2"]), int(data["root"])
            tree.pages = [{} for _ in range(int(data["n"]))]
            for name in data.files:
                number, _, field = name.partition(".")
                if field:
                    value = data[name]
                    tree.pages[int(number)][field] = value if value.shape else value.item()
        return tree


def whole_numbers(values: np.ndarray, scale: int) -> np.ndarray:
    """floor(scale * x); exact whole numbers, as objects where 64 bits may not do."""
    scaled = np.floor(scale * values.astype(np.float64))
    if scaled.size and np.abs(scaled).max() > SMALL:
        return np.array([[int(v) for v in row] for row in scaled], dtype=object).reshape(scaled.shape)
    return scaled.astype(np.int64)


def usable(vectors: DataFrame, id_column: str, vector_column: str) -> DataFrame:
    """id, vector, dim of rows whose vector has finite components only."""
    x = F.col(f"`{vector_column}`")
    fine = x.isNotNull() & F.forall(x, lambda v: v.isNotNull() & ~F.isnan(v) & (F.abs(v) < float("inf")))
    return vectors.where(fine).select(F.col(f"`{id_column}`").cast("long").alias("id"), x.cast("array<double>").alias("vector"), F.size(x).alias("dim")).where("id is not null")


def _by_dim(batches):
    """(dim, ids, rows as a matrix) for each dimension among the batches' rows, small parts at a time."""
    held: dict[int, list] = {}
    for batch in batches:
        for i, v in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist()):
            held.setdefault(len(v), []).append((i, v))
    for dim, rows in held.items():
        yield dim, np.array([r[0] for r in rows], dtype=np.int64), np.array([r[1] for r in rows], dtype=np.float64).reshape(len(rows), dim)


def top_products(vectors: DataFrame, every: int = 100, k: int = 10, scale: int = 1024, id_column: str = "vec_id", vector_column: str = "embedding") -> DataFrame:
    """The k greatest integer inner products of each query with all other rows.

    Queries are the rows whose id is divisible by ``every``; components are floor(scale * x).  Returns
    query_id, rank (from 1), vec_id, score; ties go to the smaller id; fewer than k rows if there
    are fewer.  Null vectors, vectors with a null or non-finite component and null ids take no part.
    Rows with the query's own id are not candidates; other repeated ids count each, and each row of
    a repeated query id gets a list of its own.  Vectors of different lengths are not compared.

    Every row is in a tree.  Trees and blocks of queries lie on the shared folder; a task takes a
    share of the trees and one block, and carries each query's best from tree to tree, so that a
    query gathers k rows from each of at most ``TREE_TASKS`` tasks.
    """
    spark = vectors.sparkSession
    scratch = Scratch(spark, "mtree")
    short_batches(spark, 4096)
    rows = usable(vectors, id_column, vector_column)
    number, top = rows.agg(F.count("*"), F.max(F.aggregate("vector", F.lit(0.0), lambda s, v: s + F.pow(F.floor(scale * v).cast("double"), F.lit(2.0))))).first()
    n_trees, norm = max(1, math.ceil(number / TREE_ROWS)), math.sqrt(top or 0.0) * (1 + 1e-12) + 1e-9
    tree_folder, query_folder = scratch.folder("trees"), scratch.folder("queries")

    def plant(batches):
        part = TaskContext.get().partitionId()
        for dim, ids, values in _by_dim(batches):
            path = write_whole(tree_folder, f"tree-{part:06d}", [MTree(whole_numbers(values, scale), ids, norm).dump()])
            yield pa.RecordBatch.from_pydict({"path": [path], "dim": pa.array([dim], pa.int32()), "n": pa.array([len(ids)], pa.int64())})

    def lay(batches):
        part = TaskContext.get().partitionId()
        for dim, ids, values in _by_dim(batches):
            for lo in range(0, len(ids), QUERY_BLOCK):
                sink = io.BytesIO()
                np.savez(sink, ids=ids[lo : lo + QUERY_BLOCK], values=values[lo : lo + QUERY_BLOCK])
                path = write_whole(query_folder, f"block-{part:06d}", [sink.getvalue()])
                yield pa.RecordBatch.from_pydict({"path": [path], "dim": pa.array([dim], pa.int32()), "n": pa.array([len(ids[lo : lo + QUERY_BLOCK])], pa.int64())})

    schema = "path string, dim int, n long"
    trees = scratch.save(rows.repartition(n_trees, F.xxhash64("id", "vector")).select("id", "vector").mapInArrow(plant, schema), "trees")
    queries = rows.where(F.pmod(F.col("id"), F.lit(every)) == 0)
    n_blocks = max(1, math.ceil(number / every / QUERY_BLOCK))
    blocks = scratch.save(queries.repartition(n_blocks).select("id", "vector").mapInArrow(lay, schema), "queries", few=True)
    shares = trees.withColumn("share", F.pmod(F.xxhash64("path"), F.lit(min(n_trees, TREE_TASKS)))).groupBy("share", "dim").agg(F.sort_array(F.collect_list("path")).alias("trees"))
    pairs = scratch.save(shares.join(blocks.select("dim", F.col("path").alias("block")), "dim").select("trees", "block"), "pairs", few=True)

    def search(batches):
        for batch in batches:
            for paths, block in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist()):
                with np.load(io.BytesIO(read_whole(block))) as data:
                    ids, values = data["ids"], whole_numbers(data["values"], scale)
                best = [[] for _ in ids]
                for path in paths:
                    tree = MTree.load(read_whole(path))
                    best = [tree.search(v, k, b, int(i))[0] for i, v, b in zip(ids, values, best)]
                found = [(int(i), at, -s, v) for at, (i, b) in enumerate(zip(ids, best)) for s, v in b]
                if found:
                    whence = pa.array([block] * len(found), pa.string())
                    yield pa.RecordBatch.from_arrays([whence, *[pa.array(c, pa.int64()) for c in zip(*found)]], names=["block", "query_id", "at", "score", "vec_id"])

    found = pairs.repartition(max(1, min(pairs.count(), 20_000))).mapInArrow(search, "block string, query_id long, at long, score long, vec_id long")
    # a query is a row of a block: a repeated id has as many lists as rows
    ranked = found.withColumn("rank", F.row_number().over(Window.partitionBy("block", "at").orderBy(F.desc("score"), "vec_id")))
    return ranked.where(F.col("rank") <= k).select("query_id", F.col("rank").cast("int").alias("rank"), "vec_id", "score")
