"""Approximate nearest neighbours by largest inner product: a hierarchical k-means tree searched best bin first.

Vectors get one more component that makes all lengths equal, so that the largest inner product is the smallest distance. The
tree is fitted on the driver to a bounded sample (``SAMPLE`` vectors by digest of the id); every row is then filed under a leaf. A query
keeps a priority queue of nodes by distance of their centre, and opens leaves in that order. How many, is calibrated: some
queries are answered exactly, and visits are widened until the leaves opened hold the chosen share of their true neighbours.

Neighbouring leaves form a shelf. Shelves are searched in cells of bounded size (one with very many vectors or queries becomes a
grid), by matrix products that leave out the leaves a query did not open; cells return their best few for each query, with exact double-precision scores, and ties go to the smaller id.

Defined cases: vectors that are null, zero, or hold null or non-finite components take no part, nor do rows without id; shorter vectors
count as if zeros followed; a query's own row is every row with its id; other repeated rows are candidates each; fewer candidates
than asked for are all returned; an empty table gives an empty result; further columns of the input are ignored.
"""

from __future__ import annotations

import heapq
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from twigspark.llm.common import stash

SAMPLE = 20_000
BRANCHES = 12
LEAF = 48
RECALL = 0.95
CALIBRATED_ON = 200
NEIGHBOURS = 20
EVERY = 20
MEMBERS, QUERIES = 4096, 4096
#: Neighbouring leaves that are searched in one cell.
SHELF = 32


class Tree:
    """Nodes as arrays: ``children[i]`` (node ids, empty for leaves) and ``centres[i]`` (of the children); leaves are numbered."""

    def __init__(self, points: np.ndarray, branches: int = BRANCHES, leaf: int = LEAF, seed: int = 5):
        self.children: list[np.ndarray] = []
        self.centres: list[np.ndarray] = []
        self.leaf_of: dict[int, int] = {}
        rng = np.random.default_rng(seed)
        todo = [(self._node(), np.arange(len(points)))]
        while todo:
            node, rows = todo.pop()
            own = points[rows]
            split = _kmeans(own, branches, rng) if len(rows) > leaf else None
            if split is None:
                self.leaf_of[node] = len(self.leaf_of)
                continue
            centres, label = split
            ids = [self._node() for _ in range(len(centres))]
            self.children[node], self.centres[node] = np.array(ids), centres
            todo += [(i, rows[label == k]) for k, i in enumerate(ids)]

    def _node(self) -> int:
        self.children.append(np.empty(0, np.int64))
        self.centres.append(np.empty((0, 0)))
        return len(self.children) - 1

    @property
    def leaves(self) -> int:
        return len(self.leaf_of)

    def file(self, points: np.ndarray) -> np.ndarray:
        """The leaf of each point: down the nearest centre at every level."""
        out = np.zeros(len(points), np.int64)
        todo = [(0, np.arange(len(points)))]
        while todo:
            node, rows = todo.pop()
            if node in self.leaf_of:
                out[rows] = self.leaf_of[node]
                continue
            near = _distances(points[rows], self.centres[node]).argmin(axis=1)
            todo += [(int(c), rows[near == k]) for k, c in enumerate(self.children[node]) if (near == k).any()]
        return out

    def best_bins(self, query: np.ndarray) -> Iterator[int]:
        """Leaves in the order in which the priority queue opens them."""
        queue = [(0.0, 0)]
        while queue:
            _, node = heapq.heappop(queue)
            if node in self.leaf_of:
                yield self.leaf_of[node]
                continue
            far = ((self.centres[node] - query) ** 2).sum(axis=1)
            for d, c in zip(far.tolist(), self.children[node].tolist(), strict=True):
                heapq.heappush(queue, (d, c))


def _distances(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    return (b**2).sum(axis=1)[None, :] - 2 * a @ b.T


def _kmeans(points: np.ndarray, k: int, rng: np.random.Generator, rounds: int = 10):
    """Centres and labels; None if the points cannot be told apart."""
    distinct = np.unique(points, axis=0)
    if len(distinct) < 2:
        return None
    centres = distinct[rng.choice(len(distinct), min(k, len(distinct)), replace=False)]
    for _ in range(rounds):
        label = _distances(points, centres).argmin(axis=1)
        used = np.unique(label)
        centres = np.stack([points[label == j].mean(axis=0) for j in used])
    label = _distances(points, centres).argmin(axis=1)
    used = np.unique(label)
    if len(used) < 2:
        return None
    return centres[used], np.searchsorted(used, label)


def usable(vectors: DataFrame, key: str = "vec_id", vector: str = "embedding") -> DataFrame:
    """``vec_id, vec`` (doubles) of the rows that take part; those shorter than the longest get zeros behind, which changes no inner
    product."""
    finite = F.forall(vector, lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < float("inf")))
    rows = vectors.where(F.col(key).isNotNull() & finite & F.exists(vector, lambda x: x != 0)).select(F.col(key).alias("vec_id"), F.col(vector).cast("array<double>").alias("vec"))
    longest = rows.agg(F.max(F.size("vec"))).first()[0] or 0
    return rows.select("vec_id", F.concat("vec", F.array_repeat(F.lit(0.0), F.lit(longest) - F.size("vec"))).alias("vec"))


def _matrix(column: pa.Array) -> np.ndarray:
    return column.flatten().to_numpy(zero_copy_only=False).reshape(len(column), -1) if len(column) else np.empty((0, 0))


def _lifted(points: np.ndarray, longest: float) -> np.ndarray:
    rest = np.sqrt(np.maximum(0.0, longest**2 - (points**2).sum(axis=1)))
    return np.concatenate([points, rest[:, None]], axis=1)


def best(queries: np.ndarray, own: np.ndarray, ids: np.ndarray, points: np.ndarray, k: int, opened: np.ndarray | None = None) -> list[tuple[np.ndarray, np.ndarray]]:
    """For each query the ids and scores of its ``k`` best points (its own id left out), best first, ties to the smaller id.
    ``opened`` says which points a query may see."""
    out = []
    for i in range(len(queries)):
        if i % 128 == 0:
            rough = queries[i : i + 128] @ points.T
        scores = rough[i % 128]
        seen = ids != own[i]
        other = np.flatnonzero(seen if opened is None else seen & opened[i])
        if len(other) > k:
            line = np.partition(scores[other], len(other) - k)[len(other) - k]
            other = other[scores[other] >= line - 1e-9 * (1 + abs(line))]
        exact = (points[other] * queries[i]).sum(axis=1)
        order = np.lexsort((ids[other], -exact))[:k]
        out.append((ids[other][order], exact[order]))
    return out


def _top(found: DataFrame, k: int) -> DataFrame:
    spot = Window.partitionBy("query_id").orderBy(F.desc("score"), "vec_id")
    return found.withColumn("rank", F.row_number().over(spot)).where(F.col("rank") <= k)


def exact_neighbours(index: DataFrame, queries: list[tuple[int, np.ndarray]], k: int) -> DataFrame:
    """``query_id, vec_id, score, leaf, rank``: a few queries against all rows, block by block."""
    own = np.array([q for q, _ in queries])
    matrix = np.stack([v for _, v in queries])

    def scan(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            if not batch.num_rows:
                continue
            ids, leaf = batch.column("vec_id").to_numpy(), batch.column("leaf").to_numpy()
            place = np.argsort(ids, kind="stable")
            rows = best(matrix, own, ids, _matrix(batch.column("vec")), k)
            q = np.repeat(own, [len(x[0]) for x in rows])
            found = np.concatenate([x[0] for x in rows])
            at = place[np.searchsorted(ids[place], found)]
            yield pa.RecordBatch.from_arrays([pa.array(q), pa.array(found), pa.array(np.concatenate([x[1] for x in rows])), pa.array(leaf[at])], ["query_id", "vec_id", "score", "leaf"])

    return _top(index.select("vec_id", "vec", "leaf").mapInArrow(scan, "query_id long, vec_id long, score double, leaf long"), k)


def calibrate(tree: Tree, truth: list[tuple[int, int]], queries: dict[int, np.ndarray], recall: float) -> int:
    """Leaf visits after which the share of true neighbours (``query, leaf``) inside opened leaves reaches ``recall``."""
    ranks = []
    for q in {q for q, _ in truth}:
        turn = {leaf: i for i, leaf in enumerate(tree.best_bins(queries[q]))}
        ranks += [turn[leaf] for x, leaf in truth if x == q]
    ranks.sort()
    return 1 + ranks[min(len(ranks) - 1, int(np.ceil(recall * len(ranks))) - 1)] if ranks else tree.leaves


def neighbours(vectors: DataFrame, k: int = NEIGHBOURS, every: int = EVERY, recall: float = RECALL, sample: int = SAMPLE) -> DataFrame:
    """``query_id, rank, vec_id, score`` for the rows whose id ``every`` divides, against all rows."""
    spark = vectors.sparkSession
    rows = stash(usable(vectors), "ann-rows")
    shape = rows.agg(F.count("*").alias("n"), F.max(F.aggregate("vec", F.lit(0.0), lambda a, x: a + x * x)).alias("s")).first()
    empty = "query_id long, rank int, vec_id long, score double"
    if not shape["n"]:
        return spark.createDataFrame([], empty)
    longest = float(np.sqrt(shape["s"]))
    share = min(1.0, sample / shape["n"])
    draw = F.pmod(F.xxhash64("vec_id"), F.lit(1 << 30)) < int(share * (1 << 30))
    picked = rows.where(draw).orderBy("vec_id").limit(2 * sample).toArrow()
    points = _matrix(picked.column("vec").combine_chunks()) if picked.num_rows else _matrix(rows.limit(1).toArrow().column("vec").combine_chunks())
    tree = spark.sparkContext.broadcast(Tree(_lifted(points, longest)))  # as many centres as the sample allows

    def file(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            if batch.num_rows:
                leaf = tree.value.file(_lifted(_matrix(batch.column("vec")), longest))
                yield pa.RecordBatch.from_arrays([batch.column("vec_id"), batch.column("vec"), pa.array(leaf)], ["vec_id", "vec", "leaf"])

    index = stash(rows.mapInArrow(file, "vec_id long, vec array<double>, leaf long"), "ann-index")
    asking = index.where(F.col("vec_id") % every == 0).select("vec_id", "vec")
    some = asking.orderBy(F.xxhash64("vec_id"), "vec_id").limit(CALIBRATED_ON).collect()
    if not some:
        return spark.createDataFrame([], empty)
    known = {r["vec_id"]: np.array(r["vec"]) for r in some}
    truth = [(r["query_id"], r["leaf"]) for r in exact_neighbours(index, list(known.items()), k).select("query_id", "leaf").collect()]
    visits = calibrate(tree.value, truth, {q: np.append(v, 0.0) for q, v in known.items()}, recall)
    filled = {r["leaf"]: r["n"] for r in index.groupBy("leaf").agg(F.count("*").alias("n")).collect()}  # one row a leaf

    def open_leaves(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            ids, at, shelves, opened = batch.column("vec_id").to_numpy(), [], [], []
            for i, v in enumerate(_matrix(batch.column("vec"))):
                seen, count, mine = 0, 0, {}
                for leaf in tree.value.best_bins(np.append(v, 0.0)):
                    count += 1
                    if n := filled.get(leaf, 0):
                        seen += n
                        mine.setdefault(leaf // SHELF, []).append(leaf % SHELF)
                    if count >= visits and seen > 2 * k:
                        break
                for shelf, leaves in mine.items():
                    at.append(i)
                    shelves.append(shelf)
                    opened.append(sum(1 << x for x in leaves))
            yield pa.RecordBatch.from_arrays([pa.array(ids[at], pa.int64()), batch.column("vec").take(pa.array(at, pa.int64())), pa.array(shelves, pa.int64()), pa.array(opened, pa.int64())], ["vec_id", "vec", "shelf", "leaf"])

    asked = stash(asking.mapInArrow(open_leaves, "vec_id long, vec array<double>, shelf long, leaf long"), "ann-asked")  # leaf: bits of the leaves opened
    placed = index.select("vec_id", "vec", F.expr(f"leaf div {SHELF}").alias("shelf"), (F.col("leaf") % SHELF).alias("leaf"))
    grid = placed.groupBy("shelf").agg(F.ceil(F.count("*") / MEMBERS).cast("int").alias("nm")).join(asked.groupBy("shelf").agg(F.ceil(F.count("*") / QUERIES).cast("int").alias("nq")), "shelf")
    grid = F.broadcast(grid)  # one row a shelf
    spot = F.xxhash64("vec_id")
    members = placed.join(grid, "shelf").select("shelf", F.pmod(spot, F.col("nm")).cast("int").alias("mb"), F.explode(F.sequence(F.lit(0), F.col("nq") - 1)).alias("qb"), F.lit(True).alias("member"), "vec_id", "vec", "leaf")
    askers = asked.join(grid, "shelf").select("shelf", F.explode(F.sequence(F.lit(0), F.col("nm") - 1)).alias("mb"), F.pmod(spot, F.col("nq")).cast("int").alias("qb"), F.lit(False).alias("member"), "vec_id", "vec", "leaf")

    def search(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        current, parts = None, []

        def solve() -> Iterator[pa.RecordBatch]:
            member, ids, vec, leaf = (np.concatenate([p[i] for p in parts]) for i in range(4))
            queries, own, points, names = vec[~member], ids[~member], vec[member], ids[member]
            for at in range(0, len(queries) if len(points) else 0, 512):
                part = slice(at, at + 512)
                opened = (leaf[~member][part, None] >> leaf[member][None, :] & 1).astype(bool)
                rows = best(queries[part], own[part], names, points, k, opened)
                yield pa.RecordBatch.from_arrays([pa.array(np.repeat(own[part], [len(x[0]) for x in rows])), pa.array(np.concatenate([x[0] for x in rows])), pa.array(np.concatenate([x[1] for x in rows]))], ["query_id", "vec_id", "score"])

        for batch in batches:
            if not batch.num_rows:
                continue
            cell = np.stack([batch.column(c).to_numpy() for c in ("shelf", "mb", "qb")], axis=1)
            rows = (batch.column("member").to_numpy(zero_copy_only=False), batch.column("vec_id").to_numpy(), _matrix(batch.column("vec")), batch.column("leaf").to_numpy())
            cuts = [0, *(np.flatnonzero((cell[1:] != cell[:-1]).any(axis=1)) + 1).tolist(), len(cell)]
            for a, b in zip(cuts[:-1], cuts[1:], strict=True):
                if (now := tuple(cell[a].tolist())) != current:
                    if parts:
                        yield from solve()
                    current, parts = now, []
                parts.append(tuple(x[a:b] for x in rows))
        if parts:
            yield from solve()

    cells = members.unionByName(askers).repartition("shelf", "mb", "qb").sortWithinPartitions("shelf", "mb", "qb")
    return _top(cells.mapInArrow(search, "query_id long, vec_id long, score double"), k).select("query_id", "rank", "vec_id", "score")
