"""Nearest neighbours by inner product with an inverted multi-index.

Both halves of the vectors are quantised by codebooks of their own; a cell is a pair of centroids.
A query pops cells from a heap in order of the summed inner products of its halves with the two
centroids until the cells hold enough rows, and those rows are ranked by the exact product.

Codebooks are fitted on a bounded sample; every row is indexed. How many rows a query must see is
measured, not guessed: for a bounded number of queries the exact neighbours among all rows are
found by brute force, and the number is set so that the wanted share of them is reached.

Cells are packed into blocks of a bounded number of rows (a cell that is larger is cut into several),
and queries into groups; each (block, group) pair is one matrix product in a task of its own, which
returns at most k rows for each of its queries.
"""

from __future__ import annotations

import heapq
from collections.abc import Iterator
from functools import partial

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from rankprobe.session import map_arrow, materialise, ship_code, small

#: Bound of the rows that the codebooks are fitted on.
SAMPLE_ROWS = 20_000
#: Bound of the queries whose exact neighbours set the number of rows to see.
PROBE_QUERIES = 256
BLOCK_ROWS, GROUP_QUERIES = 16_384, 4_096
RECALL = 0.96


def usable(vectors: DataFrame) -> DataFrame:
    """``vec_id, v array<double>`` of the rows that take part.

    Left out: null ids, vectors that are null, empty or zero, that hold null or non-finite
    components, or whose length is not the greatest one. Rows that repeat a vec_id all stay.
    """
    rows = vectors.select(F.col("vec_id").cast("long").alias("vec_id"), F.col("embedding").cast("array<double>").alias("v")).where("vec_id is not null and v is not null")
    fine = rows.where(F.forall("v", lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < float("inf"))) & F.exists("v", lambda x: x != 0))
    longest = fine.agg(F.max(F.size("v"))).first()[0] or 0
    return fine.where(F.size("v") == longest)


def matrix(column: pa.ChunkedArray | pa.Array) -> np.ndarray:
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    n = len(column)
    return column.flatten().to_numpy(zero_copy_only=False).astype(np.float64).reshape(n, -1) if n else np.empty((0, 0))


def kmeans(rows: np.ndarray, k: int, rounds: int = 12, seed: int = 7) -> np.ndarray:
    """Lloyd's iteration from distinct random rows; an empty centroid stays where it is."""
    rng = np.random.default_rng(seed)
    rows = np.ascontiguousarray(rows)
    centres = rows[rng.choice(len(rows), k, replace=False)].copy()
    for _ in range(rounds):
        near = nearest(rows, centres)
        sums, counts = np.zeros_like(centres), np.bincount(near, minlength=k)
        np.add.at(sums, near, rows)
        centres[counts > 0] = sums[counts > 0] / counts[counts > 0, None]
    return centres


def nearest(rows: np.ndarray, centres: np.ndarray) -> np.ndarray:
    return ((centres**2).sum(axis=1) - 2 * rows @ centres.T).argmin(axis=1)


class Codebooks:
    def __init__(self, sample: np.ndarray, k: int):
        self.half = max(1, sample.shape[1] // 2)
        self.first = kmeans(sample[:, : self.half], k)
        self.second = kmeans(sample[:, self.half :], k) if sample.shape[1] > self.half else np.zeros((1, 0))

    def cells(self, rows: np.ndarray) -> np.ndarray:
        return nearest(rows[:, : self.half], self.first) * len(self.second) + nearest(rows[:, self.half :], self.second)

    def visit(self, query: np.ndarray, counts: np.ndarray, enough: int) -> list[int]:
        """Cells in descending summed product until they hold ``enough`` rows; empty cells are passed over."""
        a, b = self.first @ query[: self.half], self.second @ query[self.half :]
        ia, ib = np.argsort(-a, kind="stable").tolist(), np.argsort(-b, kind="stable").tolist()
        a, b = np.sort(-a).tolist(), np.sort(-b).tolist()
        width, held, out = len(b), 0, []
        heap, next_in_row = [(a[0] + b[0], 0, 0)], [0] * len(a)
        while heap and held < enough:
            _, i, j = heapq.heappop(heap)
            next_in_row[i] = j + 1
            cell = ia[i] * width + ib[j]
            if counts[cell]:
                out.append(cell)
                held += counts[cell]
            # a pair enters once both pairs before it, in its row and its column, have left
            if i + 1 < len(a) and next_in_row[i + 1] == j:
                heapq.heappush(heap, (a[i + 1] + b[j], i + 1, j))
            if j + 1 < width and (i == 0 or next_in_row[i - 1] > j + 1):
                heapq.heappush(heap, (a[i] + b[j + 1], i, j + 1))
        return out


def _assign(batches: Iterator[pa.RecordBatch], books: Codebooks) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        if batch.num_rows:
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(books.cells(matrix(batch.column(1))), pa.int32())], names=["vec_id", "v", "cell"])


def _best(query_ids: np.ndarray, queries: np.ndarray, ids: np.ndarray, rows: np.ndarray, k: int, seen: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(query, row, score) of the k best rows of each query; ties to the smaller id.

    A matrix product finds who may be among them, with room for its rounding; their scores are then
    summed up component by component, so equal vectors get equal scores wherever they stand.
    """
    out: list[tuple[np.ndarray, np.ndarray, np.ndarray]] = []
    for at in range(0, len(queries), 256):
        q, own = queries[at : at + 256], query_ids[at : at + 256]
        scores = q @ rows.T
        scores[own[:, None] == ids[None, :]] = -np.inf
        if seen is not None:
            scores[~seen[at : at + 256]] = -np.inf
        if scores.shape[1] > k:
            least = np.partition(scores, scores.shape[1] - k, axis=1)[:, scores.shape[1] - k]
            least = least - 1e-9 * (1 + np.abs(np.where(np.isfinite(least), least, 0)))
        else:
            least = np.full(len(q), -np.inf)
        who, what = np.nonzero((scores >= least[:, None]) & (scores > -np.inf))
        exact = np.einsum("ij,ij->i", q[who], rows[what]) if len(who) < 2_000_000 else np.concatenate([np.einsum("ij,ij->i", q[who[i : i + 1_000_000]], rows[what[i : i + 1_000_000]]) for i in range(0, len(who), 1_000_000)])
        order = np.lexsort((ids[what], -exact, who))
        who, what, exact = who[order], what[order], exact[order]
        rank = np.arange(len(who)) - np.searchsorted(who, who)
        keep = rank < k
        out.append((at + who[keep], what[keep], exact[keep]))
    return tuple(np.concatenate(x) for x in zip(*out, strict=True))


def _probe(batches: Iterator[pa.RecordBatch], query_ids: np.ndarray, queries: np.ndarray, k: int) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        for at in range(0, batch.num_rows, BLOCK_ROWS):
            part = batch.slice(at, BLOCK_ROWS)
            cells = part.column(2).to_numpy()
            q, r, s = _best(query_ids, queries, part.column(0).to_numpy(), matrix(part.column(1)), k)
            yield pa.RecordBatch.from_arrays([pa.array(q, pa.int32()), pa.array(cells[r], pa.int32()), pa.array(s), pa.array(part.column(0).to_numpy()[r])], names=["query", "cell", "score", "vec_id"])


def _route(batches: Iterator[pa.RecordBatch], books: Codebooks, counts: list[int], enough: int, blocks: list[list[int]]) -> Iterator[pa.RecordBatch]:
    """Each query once for each block that holds a cell it visits, with those cells."""
    for batch in batches:
        if not batch.num_rows:
            continue
        vectors, picked, block_of, cells_of = matrix(batch.column(1)), [], [], []
        for n, v in enumerate(vectors):
            by_block: dict[int, list[int]] = {}
            for cell in books.visit(v, counts, enough):
                for b in blocks[cell]:
                    by_block.setdefault(b, []).append(cell)
            for b, cells in by_block.items():
                picked.append(n)
                block_of.append(b)
                cells_of.append(cells)
        rows = batch.take(pa.array(picked, pa.int64()))
        yield pa.RecordBatch.from_arrays([rows.column(0), rows.column(1), pa.array(block_of, pa.int32()), pa.array(cells_of, pa.list_(pa.int32()))], names=["query_id", "v", "block", "cells"])


def _rerank(queries: pa.Table, rows: pa.Table, k: int) -> pa.Table:
    names = ["query_id", "vec_id", "score"]
    if not queries.num_rows or not rows.num_rows:
        return pa.table([pa.array([], pa.int64()), pa.array([], pa.int64()), pa.array([], pa.float64())], names=names)
    ids, cells = rows["vec_id"].to_numpy(), rows["cell"].to_numpy()
    held, local = np.unique(cells, return_inverse=True)
    query_ids, visits = queries["query_id"].to_numpy(), queries["cells"].to_pylist()
    vectors, points, found = matrix(queries["v"]), matrix(rows["v"]), []
    for at in range(0, len(query_ids), 256):
        seen = np.array([np.isin(held, c, assume_unique=False) for c in visits[at : at + 256]])[:, local]
        q, r, s = _best(query_ids[at : at + 256], vectors[at : at + 256], ids, points, k, seen)
        found.append((query_ids[at : at + 256][q], ids[r], s))
    return pa.table([pa.array(np.concatenate(x)) for x in zip(*found, strict=True)], names=names)


def _blocks(counts: np.ndarray) -> tuple[list[list[int]], list[int]]:
    """Blocks of each cell, and into how many pieces each cell is cut."""
    of, pieces, block, room = [], [], 0, BLOCK_ROWS
    for n in counts.tolist():
        cut = -(-n // BLOCK_ROWS) if n > BLOCK_ROWS else 1
        if cut > 1 or n > room:
            block, room = block + 1, BLOCK_ROWS
        of.append(list(range(block, block + cut)))
        pieces.append(cut)
        block, room = (block + cut, BLOCK_ROWS) if cut > 1 else (block, room - n)
    return of, pieces


def search(vectors: DataFrame, queries: DataFrame, k: int = 20, recall: float = RECALL, exact: bool = False) -> DataFrame:
    """The k nearest rows of ``vectors`` found for each row of ``queries``, but never its own vec_id.

    Both have ``vec_id`` and ``embedding``; see `usable` for the rows that take part. Returns
    ``query_id, rank, vec_id, score``, nearest first, ties to the smaller vec_id; all candidates of
    a query that sees fewer than k. Rows that repeat a vec_id are one query, by their least vector, and
    a candidate each. No usable vector or query: no rows. ``exact``: every query visits all cells, so
    nothing is missed, at the cost of all pairs of queries and rows.
    """
    spark = vectors.sparkSession
    ship_code(spark)
    parts = int(spark.conf.get("spark.sql.shuffle.partitions"))
    points, asked = usable(vectors), usable(queries).groupBy("vec_id").agg(F.min("v").alias("v"))
    empty = spark.createDataFrame([], "query_id long, rank int, vec_id long, score double")
    fit = matrix(points.orderBy(F.xxhash64("vec_id"), "vec_id").limit(SAMPLE_ROWS).select("v").toArrow()["v"])
    if not len(fit):
        return empty
    total = points.count()
    books = Codebooks(fit, int(min(1024, len(fit), max(1, 2 ** round(np.log2(max(1.0, total**0.5 / 8)))))))
    index = materialise(map_arrow(points, partial(_assign, books=books), "vec_id long, v array<double>, cell int"), "cells")
    counts = np.zeros(len(books.first) * len(books.second), np.int64)
    for cell, n in index.groupBy("cell").count().collect():  # as many rows as there are cells
        counts[cell] = n

    few = asked.orderBy(F.xxhash64("vec_id", F.lit(1)), "vec_id").limit(PROBE_QUERIES).toArrow()
    if not few.num_rows:
        return empty
    few_ids, few_v = few["vec_id"].to_numpy(), matrix(few["v"])
    if few_v.shape[1] != fit.shape[1]:
        return empty
    near = map_arrow(index, partial(_probe, query_ids=few_ids, queries=few_v, k=k), "query int, cell int, score double, vec_id long")
    near = near.withColumn("r", F.row_number().over(Window.partitionBy("query").orderBy(F.desc("score"), "vec_id"))).where(F.col("r") <= k)
    wanted: dict[int, list[int]] = {}
    for query, cell in near.select("query", "cell").collect():  # PROBE_QUERIES * k rows at most
        wanted.setdefault(query, []).append(cell)
    depths = []
    for query, cells in wanted.items():
        order = books.visit(few_v[query], counts, total)
        upto = dict(zip(order, np.cumsum(counts[order]).tolist(), strict=True))
        depths += [upto[c] for c in cells]
    enough = int(np.quantile(depths, recall, method="higher")) if depths and not exact else total

    of, pieces = _blocks(counts)
    groups = -(-asked.count() // GROUP_QUERIES)
    group_of = lambda column: F.pmod(F.xxhash64(column), F.lit(groups)).cast("int")
    routed = map_arrow(asked.repartition(parts, "vec_id"), partial(_route, books=books, counts=counts.tolist(), enough=enough, blocks=of), "query_id long, v array<double>, block int, cells array<int>")
    routed = materialise(routed.withColumn("group", group_of("query_id")), "routed")
    # as many rows as there are cells, K * K of them at most
    place = spark.createDataFrame([(c, b[0], n) for c, (b, n) in enumerate(zip(of, pieces, strict=True)) if counts[c]], "cell int, block0 int, pieces int")
    placed = index.join(F.broadcast(place), "cell").withColumn("block", (F.col("block0") + F.pmod(F.xxhash64("vec_id"), F.col("pieces"))).cast("int"))
    # a block goes to the groups that visit it, and to no other
    visits = routed.select(F.col("block").alias("visited"), F.col("group").alias("by")).distinct()
    placed = placed.join(small(visits), F.col("block") == F.col("visited")).select("vec_id", "v", "cell", "block", F.col("by").alias("group"))
    found = routed.groupBy("block", "group").cogroup(placed.groupBy("block", "group")).applyInArrow(partial(_rerank, k=k), "query_id long, vec_id long, score double")
    best = found.withColumn("rank", F.row_number().over(Window.partitionBy("query_id").orderBy(F.desc("score"), "vec_id"))).where(F.col("rank") <= k)
    return best.select("query_id", F.col("rank").cast("int").alias("rank"), "vec_id", "score")


def op5_neighbours(spark: SparkSession, sf_dir: str) -> DataFrame:
    vectors = spark.read.parquet(f"{sf_dir}/embeddings.parquet")
    return search(vectors, vectors.where("vec_id % 20 = 0"))
