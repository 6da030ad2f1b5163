"""Exact top-k by inner product over a vector-approximation file.

The candidates are written once with a row number and their exact integer vectors, and once more as the approximation
file: blocks of row numbers, ids and one cell number (a byte) per component. Cells are cut at quantiles of every
dimension, so outliers do not widen them; the quantiles come from a bounded sample, the outermost edges and so all
bounds from every row.

A search has two phases. The first reads cells only: they bound every score from below and above, and a candidate stays
if its upper bound reaches the k-th greatest lower bound, first of its task, then of the whole table. The second reads
exact vectors of what stayed, in the order of the best possible score: the first few of each query, then those whose
upper bound still reaches the k-th exact score, after which the result is certain. Queries are a table of blocks; few
are broadcast, many meet the candidate blocks by a shuffle that deals both sides to a grid of tasks.

Defined cases: vectors that are null, empty or hold a null, NaN or infinite component take no part, nor do null ids;
vectors compare only with vectors of their own length; rows that share the query's id never answer it; candidate rows
that repeat an id are candidates each; query rows that repeat an id are one query, with the least of their vectors;
equal scores go to the smaller id; fewer than k candidates give fewer rows; an empty table gives none. Scores are exact
64-bit sums; vectors whose scores could leave 64 bits are refused with a ValueError, never answered wrongly.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ._base import tidied, work_dir, written

#: Cells of a dimension, vectors that fit their quantiles, vectors in a candidate block, queries in a block.
CELLS, SAMPLE, BLOCK, QUERIES = 64, 20_000, 4096, 512
#: Query blocks that may be broadcast (512 queries of 64 components are a quarter of a megabyte), and tasks of the grid for each block beyond.
BROADCAST_BLOCKS, GRID = 64, 16
#: Exact scores in the first round of the second phase, as a multiple of k.
FIRST = 4
_INDEX = "dim int, rows binary, ids binary, cells binary"


def scaled(vectors: DataFrame, scale: int = 256) -> DataFrame:
    """(vec_id, v): floor(scale * component) of the vectors that take part; components beyond 64 bits are null."""
    d = F.col("embedding").cast("array<double>")
    ok = F.col("vec_id").isNotNull() & (F.size("embedding") > 0) & F.forall(d, lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < F.lit(float("inf"))))
    cell = lambda x: F.when(F.abs(x * scale) < 2.0**62, F.floor(x * scale))
    return vectors.where(F.coalesce(ok, F.lit(False))).select(F.col("vec_id").cast("long"), F.transform(d, cell).alias("v"))


class Edges:
    """Cell edges of every dimension: cell j of dimension d holds the integers low[d, j] .. high[d, j]."""

    def __init__(self, sample: np.ndarray, least: np.ndarray, most: np.ndarray):
        marks = np.quantile(sample, np.linspace(0, 1, CELLS + 1)[1:-1], axis=0, method="lower").T if len(sample) else np.repeat(least[:, None], CELLS - 1, axis=1)
        self.marks = np.sort(np.ceil(marks).astype(np.int64), axis=1)
        self.low = np.concatenate((least[:, None], np.maximum(self.marks, least[:, None])), axis=1)
        self.high = np.concatenate((np.minimum(self.marks - 1, most[:, None]), most[:, None]), axis=1)
        self.high = np.maximum(self.high, self.low)
        # a row's bounds are q . middle +- |q| . half
        self.middle, self.half = (self.low + self.high) / 2.0, (self.high - self.low) / 2.0

    def cells(self, v: np.ndarray) -> np.ndarray:
        return np.stack([np.searchsorted(m, x, "right") for m, x in zip(self.marks, v.T)], axis=1).astype(np.uint8)


def fitted(rows: DataFrame, sample: int = SAMPLE) -> dict[int, Edges]:
    """Edges for every length: quantiles of about ``sample`` vectors chosen by hash, outermost edges of all."""
    sizes = rows.groupBy(F.size("v").alias("dim")).agg(F.count("*").alias("n")).collect()
    if not sizes:
        return {}
    n = sum(r.n for r in sizes)
    chosen = rows.where(F.pmod(F.xxhash64("vec_id"), F.lit(1_000_003)) <= min(1.0, sample / n) * 1_000_003).select("v")

    def ends(batches):
        held: dict[int, list] = {}
        for batch in batches:
            by: dict[int, list] = {}
            for v in batch["v"].to_pylist():
                by.setdefault(len(v), []).append(v)
            for dim, own in by.items():
                m = np.array(own, np.int64)
                old = held.get(dim, [m[0], m[0]])
                held[dim] = [np.minimum(old[0], m.min(axis=0)), np.maximum(old[1], m.max(axis=0))]
        yield pa.RecordBatch.from_pydict({"dim": list(held), "least": [x[0].tolist() for x in held.values()], "most": [x[1].tolist() for x in held.values()]}, schema=pa.schema([("dim", pa.int32()), ("least", pa.list_(pa.int64())), ("most", pa.list_(pa.int64()))]))

    least, most, picked = {}, {}, {}
    for r in rows.select("v").mapInArrow(ends, "dim int, least array<long>, most array<long>").toLocalIterator():  # a row a task and length
        a, b = np.array(r.least, np.int64), np.array(r.most, np.int64)
        least[r.dim], most[r.dim] = np.minimum(least.get(r.dim, a), a), np.maximum(most.get(r.dim, b), b)
    for r in chosen.limit(4 * sample).toLocalIterator():
        picked.setdefault(len(r.v), []).append(r.v)
    for dim, a in least.items():
        if float(np.maximum(np.abs(a), np.abs(most[dim])).astype(np.float64) @ np.maximum(np.abs(a), np.abs(most[dim])).astype(np.float64)) >= 2.0**62:
            raise ValueError(f"scores of vectors of length {dim} could leave 64 bits")
    return {dim: Edges(np.array(picked.get(dim, []), np.int64).reshape(-1, dim), least[dim], most[dim]) for dim in least}


def approximate(rows: DataFrame, edges: dict[int, Edges]) -> DataFrame:
    """The vector-approximation file of rows (row, vec_id, v): blocks of row numbers, ids and cells."""
    shared = rows.sparkSession.sparkContext.broadcast(edges)
    kind = pa.schema([("dim", pa.int32()), ("rows", pa.binary()), ("ids", pa.binary()), ("cells", pa.binary())])

    def run(batches):
        held: dict[int, list] = {}

        def block(dim):
            numbers, ids, vectors = zip(*held.pop(dim))
            cells = shared.value[dim].cells(np.array(vectors, np.int64))
            return pa.RecordBatch.from_pydict({"dim": [dim], "rows": [np.array(numbers, "<i8").tobytes()], "ids": [np.array(ids, "<i8").tobytes()], "cells": [cells.tobytes()]}, schema=kind)

        for batch in batches:
            for row in zip(*(batch[c].to_pylist() for c in ("row", "vec_id", "v"))):
                held.setdefault(len(row[2]), []).append(row)
                if len(held[len(row[2])]) >= BLOCK:
                    yield block(len(row[2]))
        for dim in sorted(held):
            yield block(dim)

    return rows.mapInArrow(run, _INDEX)


def query_blocks(queries: DataFrame) -> DataFrame:
    """(dim, block, query_ids, vectors) of the queries (vec_id, v), one an id."""
    one = queries.groupBy("vec_id").agg(F.min("v").alias("v"))
    kind = pa.schema([("dim", pa.int32()), ("block", pa.int64()), ("query_ids", pa.binary()), ("vectors", pa.binary())])

    def run(batches):
        held: dict[int, list] = {}

        def block(dim):
            ids, vectors = zip(*held.pop(dim))
            return pa.RecordBatch.from_pydict({"dim": [dim], "block": [ids[0]], "query_ids": [np.array(ids, "<i8").tobytes()], "vectors": [np.array(vectors, "<i8").tobytes()]}, schema=kind)

        for batch in batches:
            for row in zip(batch["vec_id"].to_pylist(), batch["v"].to_pylist()):
                held.setdefault(len(row[1]), []).append(row)
                if len(held[len(row[1])]) >= QUERIES:
                    yield block(len(row[1]))
        for dim in sorted(held):
            yield block(dim)

    return one.mapInArrow(run, "dim int, block long, query_ids binary, vectors binary")


class Filter:
    """First phase for one block of queries: candidates whose upper bound reaches the k-th greatest lower bound so far."""

    def __init__(self, ids: np.ndarray, vectors: np.ndarray, k: int, edges: Edges):
        self.ids, self.q, self.k, self.edges = ids, vectors.astype(np.float64), k, edges
        self.best = np.full((len(ids), k), -np.inf)
        # what rounding may move a bound by
        self.slack = 1.0 + 1e-11 * (np.abs(self.q) @ np.maximum(np.abs(edges.low[:, 0]), np.abs(edges.high[:, -1])).astype(np.float64))

    def block(self, ids: np.ndarray, cells: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
        """(query, candidate, lower, upper) of what stays, as places in the blocks."""
        d = np.arange(cells.shape[1])
        middle = self.q @ self.edges.middle[d, cells].T
        half = np.abs(self.q) @ self.edges.half[d, cells].T + self.slack[:, None]
        middle[self.ids[:, None] == ids[None, :]] = -np.inf
        low, up = middle - half, middle + half
        n = min(self.k, low.shape[1])
        top = -np.partition(-low, n - 1, axis=1)[:, :n]
        self.best = -np.sort(-np.concatenate((self.best, top), axis=1), axis=1)[:, : self.k]
        at, which = np.nonzero((up >= self.best[:, -1:]) & (middle > -np.inf))
        return at, which, low[at, which], up[at, which]


def filtered(index: DataFrame, blocks: DataFrame, k: int, edges: dict[int, Edges]) -> DataFrame:
    """(query_id, row, upper) of all candidates whose upper bound reaches the k-th greatest lower bound of the whole table."""
    shared = index.sparkSession.sparkContext.broadcast(edges)

    def run(batches):
        jobs: dict[tuple, Filter] = {}
        for batch in batches:
            for dim, rows, ids, cells, block, queries, vectors in zip(*(batch[c].to_pylist() for c in ("dim", "rows", "ids", "cells", "block", "query_ids", "vectors"))):
                if (job := jobs.get((dim, block))) is None:
                    if len(jobs) >= BROADCAST_BLOCKS:
                        jobs.clear()
                    job = jobs[dim, block] = Filter(np.frombuffer(queries, "<i8"), np.frombuffer(vectors, "<i8").reshape(-1, dim), k, shared.value[dim])
                at, which, low, up = job.block(np.frombuffer(ids, "<i8"), np.frombuffer(cells, np.uint8).reshape(-1, dim))
                yield pa.RecordBatch.from_arrays([pa.array(job.ids[at]), pa.array(np.frombuffer(rows, "<i8")[which]), pa.array(low), pa.array(up)], names=["query_id", "row", "low", "up"])

    if blocks.count() <= BROADCAST_BLOCKS:
        pairs = index.join(F.broadcast(blocks), "dim")
    else:  # a grid: candidate blocks dealt to GRID rows of tasks, every query block to each of them
        dealt = index.withColumn("cell", F.pmod(F.xxhash64("rows"), F.lit(GRID)))
        pairs = blocks.withColumn("cell", F.explode(F.sequence(F.lit(0).cast("long"), F.lit(GRID - 1).cast("long")))).join(dealt, ["dim", "cell"])
    stayed = written(pairs.select("dim", "rows", "ids", "cells", "block", "query_ids", "vectors").mapInArrow(tidied(run), "query_id long, row long, low double, up double"), "bounds")
    best = Window.partitionBy("query_id").orderBy(F.desc("low"), "row")
    limit = stayed.withColumn("k", F.row_number().over(best)).where(F.col("k") <= k).groupBy("query_id").agg(F.when(F.count("*") == k, F.min("low")).alias("least"))
    return stayed.join(limit, "query_id").where("least is null or up >= least").select("query_id", "row", "up")


def search(vectors: DataFrame, queries: DataFrame, k: int = 5, scale: int = 256) -> DataFrame:
    """(query_id, rank, vec_id, score): each query's k best rows of ``vectors``, its own id aside."""
    spark = vectors.sparkSession
    asked = scaled(queries, scale)
    both = scaled(vectors, scale)
    if not both.where(F.exists("v", lambda x: x.isNull())).isEmpty() or not asked.where(F.exists("v", lambda x: x.isNull())).isEmpty():
        raise ValueError("scaled components leave 64 bits")
    exact = written(both.withColumn("row", F.monotonically_increasing_id()), "vectors")
    edges = fitted(exact)
    path = work_dir(spark, "va-file")
    approximate(exact, edges).write.parquet(path)
    index = spark.read.schema(_INDEX).parquet(path)
    asked = written(asked.groupBy("vec_id").agg(F.min("v").alias("v")), "queries")
    blocks = written(query_blocks(asked.where(F.size("v").isin(list(edges)))), "query-blocks")
    stayed = written(filtered(index, blocks, k, edges), "candidates")
    # ranks are cut where they are made, so that each task passes on a few rows of a query, however many tie
    order = Window.partitionBy("query_id").orderBy(F.desc("up"), "row")
    start = written(stayed.withColumn("place", F.row_number().over(order)).where(F.col("place") <= FIRST * k).drop("place"), "start")

    def scored(pairs: DataFrame) -> DataFrame:
        both = pairs.join(exact.withColumnRenamed("v", "b"), "row").join(asked.select(F.col("vec_id").alias("query_id"), F.col("v").alias("a")), "query_id")
        score = F.aggregate(F.zip_with("a", "b", lambda x, y: x * y), F.lit(0).cast("long"), lambda s, x: s + x)
        return both.select("query_id", "vec_id", "row", score.alias("score"))

    best = Window.partitionBy("query_id").orderBy(F.desc("score"), "vec_id", "row")
    first = written(scored(start), "scores")
    sure = first.withColumn("rank", F.row_number().over(best)).where(F.col("rank") <= k).groupBy("query_id").agg(F.when(F.count("*") == k, F.min("score")).alias("least"))
    rest = stayed.join(sure, "query_id").where("up >= least").select("query_id", "row", "up").join(start.select("query_id", "row"), ["query_id", "row"], "left_anti")
    found = first.unionByName(scored(rest))
    return found.withColumn("rank", F.row_number().over(best)).where(F.col("rank") <= k).select("query_id", "rank", "vec_id", "score")
