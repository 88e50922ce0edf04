"""Operator 8: nearest neighbours by a forest of random-projection trees with one priority queue for all trees.

Splits are learned on a bounded sample (``SAMPLE`` rows); every row is put into one leaf of each tree.  A query
walks down all trees and keeps the branches it left in one queue, ordered by how far behind the splits they lie;
the nearest leaves are opened until ``visits`` are.  How many visits reach ``RECALL`` is measured on the sample,
against brute force.  Visited leaves meet their rows in a join on tree and leaf, large leaves in parts of bounded
size, and candidates are compared exactly, in double precision, on the original vectors.

Trees have a fixed depth, so leaves grow with the table and are compared in parts: deeper trees would make a query open
more leaves, each of which gives candidates, and that product would grow with the square of the rows.
Vectors without any structure, all about as far from one another, have no short list: the visits that the
recall needs then open a large share of the leaves, as ``visited_share`` tells.

Nulls and odd rows: rows whose id or vector is null, or whose vector is zero, of another length than most, or holds
a null or non-finite number, take no part; of rows with one id the least vector counts; of equal vectors only the first
ids can be among the nearest, so no more are kept as candidates; ties, also between multiples of one vector, go to the
smaller id; with fewer candidates than
asked all that are found are returned; an empty table gives no rows.
"""

from __future__ import annotations

import heapq
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .common import durable, ship, table

SAMPLE, TREES, DEPTH, LEAF = 8192, 8, 7, 8
NEAREST, RECALL, TRIALS = 5, 0.94, 128
#: How far below the last of the nearest a rounded cosine may lie and still be compared exactly; pairs compared at a time.
MARGIN, PAIRS = 1e-9, 1 << 16
#: Rows of a leaf that meet its queries in one task.
PART = 4096


class Forest:
    """Trees as one table of splits: normal, threshold and the two nodes below; leaves are numbered from -1 down."""

    def __init__(self, sample: np.ndarray, trees: int = TREES, depth: int = DEPTH, seed: int = 7):
        rng = np.random.default_rng(seed)
        self.normal: list[np.ndarray] | np.ndarray = []
        self.least: list[float] | np.ndarray = []
        self.below: list[list[int]] | np.ndarray = []
        self.leaves, self.roots = 0, []
        unit = sample / np.linalg.norm(sample, axis=1, keepdims=True) if len(sample) else sample
        for _ in range(trees):
            self.roots.append(self._grow(unit, np.arange(len(unit)), depth, rng))
        self.normal = np.array(self.normal).reshape(-1, sample.shape[1] if sample.ndim == 2 else 1)
        self.least, self.below = np.array(self.least), np.array(self.below, int).reshape(-1, 2)
        self.visits = self.leaves

    def _grow(self, unit: np.ndarray, rows: np.ndarray, depth: int, rng) -> int:
        if depth and len(rows) > LEAF:
            a, b = unit[rng.choice(rows, 2, replace=False)]
            way = a - b
            if np.any(way):
                at = unit[rows] @ (way := way / np.linalg.norm(way))
                least = float(np.median(at))
                if 0 < (over := at > least).sum() < len(rows):
                    me = len(self.least)
                    self.normal.append(way), self.least.append(least), self.below.append([0, 0])
                    self.below[me] = [self._grow(unit, rows[~over], depth - 1, rng), self._grow(unit, rows[over], depth - 1, rng)]
                    return me
        self.leaves += 1
        return -self.leaves

    def margins(self, unit: np.ndarray) -> np.ndarray:
        return unit @ self.normal.T - self.least

    def leaves_of(self, unit: np.ndarray) -> np.ndarray:
        """The leaf of each row in each tree."""
        side = (self.margins(unit) > 0).astype(int)
        out = np.empty((len(unit), len(self.roots)), int)
        for t, root in enumerate(self.roots):
            at = np.full(len(unit), root)
            while (open_ := np.flatnonzero(at >= 0)).size:
                at[open_] = self.below[at[open_], side[open_, at[open_]]]
            out[:, t] = at
        return out

    def search(self, margins: np.ndarray, visits: int) -> list[int]:
        """The leaves that one query opens, nearest first."""
        queue, out = [(0.0, root) for root in self.roots], []
        heapq.heapify(queue)
        below, m = self.below, margins
        while queue and len(out) < visits:
            far, node = heapq.heappop(queue)
            while node >= 0:
                x = m[node]
                near, other = (1, 0) if x > 0 else (0, 1)
                heapq.heappush(queue, (far + x * x, int(below[node, other])))
                node = int(below[node, near])
            out.append(node)
        return out

    def visited_share(self, rows: np.ndarray) -> float:
        """The share of these rows that a search from one of them compares, on average."""
        unit = rows / np.linalg.norm(rows, axis=1, keepdims=True)
        home, some = self.leaves_of(unit), np.linspace(0, len(unit) - 1, min(32, len(unit))).astype(int)
        return float(np.mean([np.isin(home, self.search(m, self.visits)).any(axis=1).mean() for m in self.margins(unit[some])]))

    def calibrate(self, sample: np.ndarray) -> None:
        """Sets ``visits``: the fewest that find RECALL of the true nearest of some sample rows."""
        unit = sample / np.linalg.norm(sample, axis=1, keepdims=True)
        some = np.linspace(0, len(unit) - 1, min(TRIALS, len(unit))).astype(int)
        near = unit[some] @ unit.T
        near[np.arange(len(some)), some] = -9
        k = min(NEAREST, len(unit) - 1)
        if k < 1:
            return
        true = np.argpartition(-near, k - 1, axis=1)[:, :k]
        home, margins = self.leaves_of(unit), self.margins(unit[some])
        opened = []
        for m, row in zip(margins, true, strict=True):
            rank = {leaf: i for i, leaf in enumerate(self.search(m, self.leaves))}
            opened += [min(rank[leaf] for leaf in home[x].tolist()) + 1 for x in row]
        self.visits = int(np.quantile(opened, RECALL, method="higher"))


def usable(rows: DataFrame) -> DataFrame:
    """Rows (vec_id, v) that take part, one for each id; v holds floats if the table does, else doubles."""
    v = F.col("embedding")
    v = v if dict(rows.dtypes)["embedding"] == "array<float>" else v.cast("array<double>")
    fine = rows.select(F.col("vec_id").cast("long").alias("vec_id"), v.alias("v")).where(
        F.col("vec_id").isNotNull() & F.col("v").isNotNull() & F.forall("v", lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < float("inf")))
        & F.exists("v", lambda x: x != 0))
    size = fine.groupBy(F.size("v").alias("n")).count().orderBy(F.desc("count"), "n").first()
    if size is None:
        return fine
    fine = fine.where(F.size("v") == size["n"])
    if fine.groupBy("vec_id").count().where("count > 1").isEmpty():
        return fine
    return fine.groupBy("vec_id").agg(F.min("v").alias("v"))


def _matrix(column: pa.Array) -> np.ndarray:
    return column.flatten().to_numpy().astype(np.float64).reshape(len(column), -1)


def _index(forest: Forest, parts: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for at in range(0, batch.num_rows, 2048):
                part = batch.slice(at, 2048)
                v = _matrix(part.column("v"))
                leaf = forest.leaves_of(v / np.linalg.norm(v, axis=1, keepdims=True))
                ids = part.column("vec_id")
                for t in range(leaf.shape[1]):
                    yield pa.RecordBatch.from_arrays([pa.array(leaf[:, t].astype(np.int32)), pa.array((ids.to_numpy() % parts).astype(np.int32)), ids, part.column("v"), pa.array([False] * len(ids))], names=["leaf", "part", "id", "v", "asks"])

    return run


def _ask(forest: Forest, parts: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for at in range(0, batch.num_rows, 128):
                some = batch.slice(at, 128)
                v = _matrix(some.column("v"))
                found = [forest.search(m, forest.visits) for m in forest.margins(v / np.linalg.norm(v, axis=1, keepdims=True))]
                row = np.repeat(np.arange(len(v)), [len(f) * parts for f in found])
                leaf = np.repeat(np.concatenate(found), parts).astype(np.int32)
                part = np.tile(np.arange(parts), len(leaf) // parts).astype(np.int32)
                take = pa.array(row)
                yield pa.RecordBatch.from_arrays([pa.array(leaf), pa.array(part), some.column("vec_id").take(take), some.column("v").take(take), pa.array([True] * len(row))], names=["leaf", "part", "id", "v", "asks"])

    return run


def cosines(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Row by row, in one fixed order of operations."""
    return (a * b).sum(axis=1) / (np.sqrt((a * a).sum(axis=1)) * np.sqrt((b * b).sum(axis=1)))


def _compare(nearest: int):
    def run(group: pa.Table) -> pa.Table:
        asks = group.column("asks").to_numpy()
        ids = group.column("id").to_numpy()
        v = _matrix(group.column("v").combine_chunks())
        q, c, qi, ci = v[asks], v[~asks], ids[asks], ids[~asks]
        out = []
        if len(q) and len(c):
            unit = (c / np.linalg.norm(c, axis=1, keepdims=True)).T
            k = min(nearest + 1, len(c))  # one more, as the query itself may be among them
            for at in range(0, len(q), 256):
                some = q[at : at + 256]
                near = some / np.linalg.norm(some, axis=1, keepdims=True) @ unit
                least = -np.partition(-near, k - 1, axis=1)[:, k - 1] - MARGIN
                a, b = np.nonzero(near >= least[:, None])
                ok = qi[a + at] != ci[b]
                a, b = a[ok] + at, b[ok]
                score = np.concatenate([np.zeros(0), *(cosines(q[a[i : i + PAIRS]], c[b[i : i + PAIRS]]) for i in range(0, len(a), PAIRS))])
                order = np.lexsort((ci[b], -score, a))
                a, b, score = a[order], b[order], score[order]
                rank = np.arange(len(a)) - np.searchsorted(a, a)
                a, b, score = (x[rank < nearest] for x in (a, b, score))
                out.append((qi[a], ci[b], score))
        cols = [np.concatenate(c) for c in zip(*out, strict=True)] if out else [np.zeros(0, np.int64), np.zeros(0, np.int64), np.zeros(0)]
        return pa.table(dict(zip(("query_id", "vec_id", "score"), map(pa.array, cols), strict=True)))

    return run


def fit(rows: DataFrame) -> Forest | None:
    """A forest from the first SAMPLE rows by a hash of their ids."""
    sample = rows.orderBy(F.xxhash64("vec_id"), "vec_id").limit(SAMPLE).select("v").toArrow().column("v").combine_chunks()
    if not len(sample):
        return None
    forest = Forest(_matrix(sample))
    forest.calibrate(_matrix(sample))
    return forest


def nearest(rows: DataFrame, queries: DataFrame, k: int = NEAREST) -> DataFrame:
    """The k nearest of ``rows`` (vec_id, v) for each of ``queries`` (vec_id, v): query_id, rank, vec_id, score."""
    ship(rows.sparkSession)
    forest = fit(rows)
    if forest is None:
        return rows.sparkSession.createDataFrame([], "query_id long, rank int, vec_id long, score double")
    parts = max(1, -(-rows.count() * len(forest.roots) // (forest.leaves * PART)))
    entry = f"leaf int, part int, id long, v {dict(rows.dtypes)['v']}, asks boolean"
    first = rows.withColumn("nth", F.row_number().over(Window.partitionBy("v").orderBy("vec_id"))).where(F.col("nth") <= k + 1).drop("nth")
    entries = first.mapInArrow(_index(forest, parts), entry).unionByName(queries.mapInArrow(_ask(forest, parts), entry))
    found = entries.groupBy("leaf", "part").applyInArrow(_compare(k), "query_id long, vec_id long, score double")
    best = found.groupBy("query_id", "vec_id").agg(F.max("score").alias("score"))
    rank = F.row_number().over(Window.partitionBy("query_id").orderBy(F.desc("score"), "vec_id"))
    return best.select("query_id", rank.alias("rank"), "vec_id", "score").where(F.col("rank") <= k)


def op8_vector_forest(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = durable(usable(table(spark, sf_dir, "embeddings")))
    return nearest(rows, rows.where(F.col("vec_id") % 50 == 0))
