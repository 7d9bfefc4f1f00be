"""Exact top-k inner products by aggregation of sorted lists without random access.

Candidate vectors are packed into blocks; a block holds, for every dimension, its rows in the
order of that component, and each row's length. A query reads all lists of a block in step, from the
end that its own component's sign makes the best. Of what has not been seen of a row, each list
bounds its part by the value it has come to (above) and its last value (below), and the lengths of
the unseen parts of row and query bound their product; the tighter of the two counts. Reading
stops when no row outside the best can exceed the k-th lower bound but for a few, which then get their final
scores. Blocks answer alone, the k best of all blocks are merged at the end.

All queries of a batch read a list's entries together: at one depth the entries seen are the same for
all queries of one sign, so totals and bounds of a batch are products with the block's seen entries. The
first queries of a block try depths from shallow to deep, the others begin where these ended.

Candidates and queries meet in the cells of a grid: a cell has a group of candidate blocks and a part of the
queries of bounded size. Queries are dealt to the cells of all groups, blocks to those of all parts, both in the
smallest integers that hold them. A cell's task keeps its queries and goes through its blocks one by one, each of
which reaches Python once; nothing is broadcast, and no row is joined.

Defined results: vectors that are null, empty, or hold a null or non-finite component take no
part. Vectors of different lengths are not compared. Rows with the query's own id are no candidates
for it; other rows that repeat an id are all candidates. Queries that repeat an id with other
vectors are ranked apart under that id, those that repeat the vector too count once. Where scores could leave the range
of 64-bit integers an OverflowError is raised.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from tagsurge.llm.common import ship

BLOCK_ROWS = 8192
QUERY_ROWS = 128
#: Queries of a cell, about, and blocks of a cell where enough cells are there for all cores.
CELL_QUERIES, CELL_BLOCKS = 1 << 16, 32
#: Shares of the lists after which bounds are compared.
DEPTHS = (1 / 16, 1 / 8, 1 / 4, 3 / 8, 1 / 2, 5 / 8, 3 / 4, 7 / 8, 1)
#: Queries of a block that look for the depth at which the others begin.
PILOTS = 8
#: Share of |query| * |row| by which rounding may move a bound.
_ROUNDING = 1e-9


def integer_vectors(vectors: DataFrame, key: str, column: str, scale: int) -> DataFrame:
    """(id, v array<bigint>, dim) with v = floor(scale * x); rows that take no part are left out."""
    x = F.col(column)
    odd = F.exists(x, lambda c: c.isNull() | F.isnan(c) | (F.abs(c) == float("inf")))
    rows = vectors.where(x.isNotNull() & (F.size(x) > 0) & ~odd)
    return rows.select(F.col(key).cast("bigint").alias("id"), F.transform(x, lambda c: F.floor(c.cast("double") * scale).cast("bigint")).alias("v")).withColumn("dim", F.size("v"))


def _narrow(matrix: np.ndarray) -> np.ndarray:
    """The matrix in the smallest integers that hold it."""
    low, high = int(matrix.min(initial=0)), int(matrix.max(initial=0))
    return matrix.astype(next(t for t in (np.int16, np.int32, np.int64) if np.iinfo(t).min <= low and high <= np.iinfo(t).max))


def _matrix(data: bytes, rows: int, dim: int) -> np.ndarray:
    return np.frombuffer(data, f"<i{len(data) // (rows * dim)}").reshape(rows, dim)


def _packed(vectors: DataFrame, rows: int) -> DataFrame:
    """Blocks of up to ``rows`` vectors of one length: (dim, block, ids, matrix)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: dict[int, tuple[list, list]] = {}

        def close(dim: int) -> pa.RecordBatch:
            ids, parts = held.pop(dim)
            ids = np.array(ids, np.int64)
            if np.abs(np.array(parts, np.int64).astype(np.float64)).max() >= 1 << 62:
                raise OverflowError("a component leaves the range of 64-bit integers")
            return pa.RecordBatch.from_pydict({"dim": pa.array([dim], pa.int32()), "block": pa.array([int(ids[0]) ^ len(ids)], pa.int64()), "ids": pa.array([ids.tobytes()], pa.binary()), "matrix": pa.array([_narrow(np.array(parts, np.int64)).tobytes()], pa.binary())})

        for batch in batches:
            for i, v, dim in zip(*(batch.column(k).to_pylist() for k in range(3)), strict=True):
                ids, parts = held.setdefault(dim, ([], []))
                ids.append(i)
                parts.append(v)
                if len(ids) >= rows:
                    yield close(dim)
        for dim in list(held):
            yield close(dim)

    return vectors.select("id", "v", "dim").mapInArrow(run, "dim int, block bigint, ids binary, matrix binary")


class Lists:
    """A block's sorted lists, one a dimension, and the lengths of its rows."""

    def __init__(self, ids: np.ndarray, matrix: np.ndarray):
        self.ids, self.matrix = ids, matrix
        self.values = matrix.astype(np.float64)
        order = np.argsort(matrix, 0, kind="stable")
        self.place = np.empty(matrix.shape, np.int32)
        np.put_along_axis(self.place, order, np.arange(len(matrix), dtype=np.int32)[:, None], 0)
        self.ascending = np.take_along_axis(self.values, order, 0)
        self.squares = self.values**2
        self.lengths = self.squares.sum(1)
        self.largest = int(np.abs(matrix).max(initial=0))
        self.begin = 0
        self._seen: tuple = (None, None)

    def seen(self, depth: int) -> list[np.ndarray]:
        """Transposed marks, values and squares of the entries among the ``depth`` best, then the ``depth`` worst of each list."""
        if self._seen[0] != depth:
            found = []
            for mark in (self.place >= len(self.place) - depth, self.place < depth):
                found += [np.ascontiguousarray(x.T, np.float64) for x in (mark, np.where(mark, self.values, 0), np.where(mark, self.squares, 0))]
            self._seen = (depth, found)
        return self._seen[1]

    def bounds(self, queries: np.ndarray, depth: int) -> tuple[np.ndarray, np.ndarray]:
        """Lower and upper bound of every (query, row) score when ``depth`` entries of each list have been read."""
        n = len(self.place)
        up, down = np.maximum(queries, 0), np.minimum(queries, 0)
        top, top_values, top_squares, low, low_values, low_squares = self.seen(depth)
        total = up @ top_values + down @ low_values
        if depth >= n:
            return total, total
        came_to = up * self.ascending[n - depth], down * self.ascending[depth - 1]
        last = up * self.ascending[0], down * self.ascending[-1]
        upper = sum(x.sum(1) for x in came_to)[:, None] - came_to[0] @ top - came_to[1] @ low
        lower = sum(x.sum(1) for x in last)[:, None] - last[0] @ top - last[1] @ low
        row_rest = self.lengths - (queries > 0) @ top_squares - (queries < 0) @ low_squares
        query_rest = (queries**2).sum(1)[:, None] - (up**2) @ top - (down**2) @ low
        reach = np.sqrt(np.maximum(row_rest, 0) * np.maximum(query_rest, 0))
        reach += _ROUNDING * np.sqrt(self.lengths)[None, :] * np.sqrt((queries**2).sum(1))[:, None]
        return total + np.maximum(lower, -reach), total + np.minimum(upper, reach)

    def _read(self, queries: np.ndarray, own: np.ndarray, k: int, begin: int) -> list[tuple[np.ndarray, int, int]]:
        """For each query the rows that may be among its best, the depth read and its number in DEPTHS."""
        n = len(self.place)
        out: list = [None] * len(queries)
        live = np.arange(len(queries))
        for number in range(begin, len(DEPTHS)):
            depth = min(n, max(1, int(np.ceil(DEPTHS[number] * n))))
            lower, upper = self.bounds(queries[live], depth)
            lower[own[live]] = -np.inf
            bar = np.partition(lower, n - k, 1)[:, n - k] if n > k else np.full(len(live), -np.inf)
            # Scores that bounds settle to within rounding may tie with the k-th.
            opened = (upper >= (bar - _ROUNDING * np.abs(bar))[:, None]) & ~own[live]
            done = (opened.sum(1) <= max(4 * k, n // 16)) | (depth >= n)
            for q in np.flatnonzero(done):
                out[live[q]] = np.flatnonzero(opened[q]), depth, number
            live = live[~done]
            if not len(live):
                break
        return out

    def best(self, names: np.ndarray, queries: np.ndarray, k: int) -> list[tuple[np.ndarray, np.ndarray, int]]:
        """(rows, scores, depth read) of each query's k best rows of the block, ties to the smaller id."""
        if self.largest * int(np.abs(queries).max(initial=0)) * queries.shape[1] >= 1 << 63:
            raise OverflowError("scores may leave the range of 64-bit integers")
        own = self.ids[None, :] == names[:, None]
        asked = queries.astype(np.float64)
        found = []
        if not self.begin:
            found = self._read(asked[:PILOTS], own[:PILOTS], k, 0)
            self.begin = int(np.median([number for _, _, number in found])) if found else 0
        found += self._read(asked[len(found) :], own[len(found) :], k, self.begin)
        out = []
        for q, (rows, depth, _) in zip(queries, found, strict=True):
            score = self.matrix[rows] @ q
            first = np.lexsort((self.ids[rows], -score))[:k]
            out.append((rows[first], score[first], depth))
        return out


def top_k(vectors: DataFrame, queries: DataFrame, k: int, key: str = "vec_id", column: str = "embedding", scale: int = 1024, groups: int | None = None) -> DataFrame:
    """(query_id, rank, vec_id, score): each query's k best rows of ``vectors``, ties to the smaller id."""
    spark = vectors.sparkSession
    ship(spark)
    blocks, n_queries = -(-vectors.count() // BLOCK_ROWS), queries.count()
    groups = groups or max(1, min(blocks, 4 * spark.sparkContext.defaultParallelism), blocks // CELL_BLOCKS)
    parts = max(1, -(-n_queries // CELL_QUERIES))
    numbers = lambda n: F.explode(F.sequence(F.lit(0), F.lit(n - 1)))
    dealt = lambda n: F.pmod(F.xxhash64("dim", "block"), F.lit(n)).cast("int")
    lists = _packed(integer_vectors(vectors, key, column, scale), BLOCK_ROWS).withColumn("g", dealt(groups)).withColumn("part", numbers(parts))
    spread = max(1, min(int(spark.conf.get("spark.sql.shuffle.partitions")), n_queries // (4 * QUERY_ROWS)))
    wanted = integer_vectors(queries, key, column, scale).distinct().repartition(spread, "id")
    asked = _packed(wanted, QUERY_ROWS).withColumn("part", dealt(parts)).withColumn("g", numbers(groups))
    cell = (F.col("g") * parts + F.col("part")).alias("cell")
    rows = [x.select(cell, F.lit(k).alias("kind"), "dim", "ids", "matrix") for k, x in enumerate((asked, lists))]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        at, held = None, {}
        for batch in batches:
            for cell, kind, dim, ids, matrix in zip(*(batch.column(c).to_pylist() for c in range(5)), strict=True):
                if cell != at:
                    at, held = cell, {}
                ids = np.frombuffer(ids, np.int64)
                matrix = _matrix(matrix, len(ids), dim)
                if kind == 0:
                    digests = [int.from_bytes(hashlib.blake2b(q.tobytes(), digest_size=8).digest(), "big", signed=True) for q in matrix.astype(np.int64)]
                    held.setdefault(dim, []).append((ids, np.array(digests, np.int64), matrix))
                    continue
                block = Lists(ids, matrix.astype(np.int64)) if dim in held else None
                for names, digests, asked_for in held.get(dim, ()):
                    found = block.best(names, asked_for.astype(np.int64), k)
                    many = [len(rows) for rows, _, _ in found]
                    columns = [np.repeat(names, many), np.repeat(digests, many), *(np.concatenate(c) for c in ([block.ids[r] for r, _, _ in found], [s for _, s, _ in found]))]
                    yield pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in columns], names=["query_id", "query", "vec_id", "score"])

    met = rows[0].unionAll(rows[1]).repartition(4 * groups * parts, "cell").sortWithinPartitions("cell", "kind")
    found = met.mapInArrow(run, "query_id bigint, query bigint, vec_id bigint, score bigint")
    order = Window.partitionBy("query_id", "query").orderBy(F.col("score").desc(), "vec_id")
    return found.withColumn("rank", F.row_number().over(order)).where(F.col("rank") <= k).select("query_id", "rank", "vec_id", "score")
