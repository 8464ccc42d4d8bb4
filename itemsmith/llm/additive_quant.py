"""Approximate nearest neighbours by additive quantisation.

A vector is coded as a sum of full-dimensional codewords, one of each codebook.
Codebooks start as residual k-means and are refined together by least squares on
a bounded, documented sample. Every vector is encoded by beam search; the index
keeps its codes, the norm of its reconstruction and the vector itself. A query
makes lookup tables of inner products; stored norm minus twice the looked-up sums
chooses ``rerank`` rows of each part of the index, and their exact distances in
double precision, on the original vectors, decide.

Queries are taken in blocks of a fixed size against all rows, so neither the
driver nor a task holds more than one block. A task sends its ``k`` best rows for
each query, not its shortlist.

Edge cases: null and zero vectors, those with null or not finite components, null
ids and vectors of another length than the commonest take no part; with fewer
candidates all are returned; ties go to the smaller id. Rows are told apart by
themselves, not by their ids: rows that repeat an id are candidates each, also of
each other, and queries each. Vectors far longer than usual are coded shortened,
and if one is a query all rows are compared with it exactly. Other columns,
whatever their names, are not read; an empty table gives an empty result.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import cut, shared_folder

#: Rows that codebooks may be fitted on; a documented bound.
SAMPLE = 8192
BOOKS, WORDS, BEAM = 32, 16, 8
QUERY_BLOCK = 2048
#: Rows that a task codes or scores at once.
PART = 8192
#: Vectors of more than this many times the sample's median length are coded shortened.
LONG = 1000.0


def usable(vectors: DataFrame, key: str, vector: str) -> DataFrame:
    """(id, v) in double precision of the rows that take part."""
    v = F.col("v")
    rows = vectors.select(vectors[key].cast("long").alias("id"), vectors[vector].cast("array<double>").alias("v")).where(F.col("id").isNotNull() & v.isNotNull())
    finite = F.forall(v, lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < float("inf")))
    return rows.where(finite & F.exists(v, lambda x: x != 0))


def matrix(column: pa.Array, dim: int) -> np.ndarray:
    return column.flatten().to_numpy(zero_copy_only=False).reshape(-1, dim)


def lengths(x: np.ndarray) -> np.ndarray:
    """Euclidean lengths of the rows, also where squares leave the range of doubles."""
    with np.errstate(over="ignore", under="ignore"):
        found = np.sqrt(np.cumsum(x * x, axis=1)[:, -1])  # one component after the other, as a plain loop adds them
        odd = np.flatnonzero((found == np.inf) | (found < 1e-140))
        if len(odd):
            top = np.abs(x[odd]).max(1)
            found[odd] = top * np.sqrt(((x[odd] / np.maximum(top, 5e-324)[:, None]) ** 2).sum(1))
    return found


def shortened(x: np.ndarray, limit: float) -> np.ndarray:
    """The rows with those that are longer than ``limit`` brought to that length, for codes and tables only."""
    size = lengths(x)
    return x * np.minimum(1.0, limit / np.maximum(size, 5e-324))[:, None]


def kmeans(x: np.ndarray, k: int, rng: np.random.Generator, rounds: int = 12) -> np.ndarray:
    centres = x[rng.choice(len(x), k, replace=len(x) < k)].copy()
    for _ in range(rounds):
        near = ((centres**2).sum(1) - 2 * x @ centres.T).argmin(1)
        total, count = np.zeros_like(centres), np.bincount(near, minlength=k)
        np.add.at(total, near, x)
        empty = count == 0
        centres = total / np.maximum(count, 1)[:, None]
        if empty.any():
            centres[empty] = x[rng.choice(len(x), int(empty.sum()))]
    return centres


def encode(x: np.ndarray, books: np.ndarray, beam: int = BEAM, step: int = 2048) -> np.ndarray:
    """Codes by beam search over the codebooks in turn, as (rows, books) uint8."""
    count, words, dim = books.shape
    flat = books.reshape(-1, dim)
    cross, norms = flat @ flat.T, (flat**2).sum(1)
    out = np.zeros((len(x), count), np.uint8)
    for at in range(0, len(x), step):
        part = x[at : at + step]
        inner = part @ flat.T
        codes, cost = np.zeros((len(part), 1, 0), np.int64), np.zeros((len(part), 1))
        rows = np.arange(len(part))[:, None]
        for m in range(count):
            own = slice(m * words, (m + 1) * words)
            added = (norms[own] - 2 * inner[:, own])[:, None, :] + sum(2 * cross[codes[:, :, j] + j * words, own] for j in range(m))
            total = (cost[:, :, None] + added).reshape(len(part), -1)
            keep = min(beam, total.shape[1])
            best = np.argpartition(total, keep - 1, axis=1)[:, :keep] if keep < total.shape[1] else np.tile(np.arange(keep), (len(part), 1))
            cost = np.take_along_axis(total, best, 1)
            codes = np.concatenate([codes[rows, best // words], (best % words)[:, :, None]], axis=2)
        out[at : at + step] = codes[np.arange(len(part)), cost.argmin(1)]
    return out


def train(x: np.ndarray, books: int = BOOKS, words: int = WORDS, rounds: int = 3, seed: int = 7) -> np.ndarray:
    """Residual k-means, then turns of beam search and joint least squares."""
    rng, left, found = np.random.default_rng(seed), x.astype(np.float64), []
    for _ in range(books):
        centres = kmeans(left, words, rng)
        left = left - centres[((centres**2).sum(1) - 2 * left @ centres.T).argmin(1)]
        found.append(centres)
    made = np.stack(found)
    for _ in range(rounds):
        at = encode(x, made) + np.arange(books) * words
        design = np.zeros((len(x), books * words))
        design[np.arange(len(x))[:, None], at] = 1
        made = np.linalg.solve(design.T @ design + 1e-3 * np.eye(books * words), design.T @ x + 1e-3 * made.reshape(books * words, -1)).reshape(made.shape)
    return made


def reconstruct(codes: np.ndarray, books: np.ndarray) -> np.ndarray:
    return sum(books[m][codes[:, m]] for m in range(len(books)))


INDEX = "row bigint, id bigint, v array<double>, codes binary, norm double"


def build_index(rows: DataFrame, books: np.ndarray, limit: float = np.inf) -> DataFrame:
    """INDEX rows: beside its vector every row has its codes and the squared norm of what they add up to."""
    dim = books.shape[2]

    def run(batches):
        for batch in batches:
            for at in range(0, len(batch), PART):
                part = batch.slice(at, PART)
                codes = encode(shortened(matrix(part.column("v"), dim), limit), books)
                norm = (reconstruct(codes, books) ** 2).sum(1)
                yield pa.RecordBatch.from_arrays([part.column("row"), part.column("id"), part.column("v"), pa.array([c.tobytes() for c in codes], pa.binary()), pa.array(norm)], ["row", "id", "v", "codes", "norm"])

    return rows.select("row", "id", "v").mapInArrow(run, INDEX)


def pair_tables(query: np.ndarray, books: np.ndarray) -> np.ndarray:
    """Inner products of a query with the sums of two words, for each pair of codebooks: (pairs, words * words)."""
    inner = books @ query
    if len(inner) % 2:
        inner = np.concatenate([inner, np.zeros_like(inner[:1])])
    return (inner[::2, :, None] + inner[1::2, None, :]).reshape(len(inner) // 2, -1)


def nearest_in(batch: pa.RecordBatch, asked: tuple, books: np.ndarray, k: int, rerank: int, limit: float, held: list) -> None:
    """Merge the rows of a batch into ``held``, the best (score, id, row) of each query: lookup tables choose ``rerank`` rows, their exact distances decide."""
    own, queries, count, words = asked[0], asked[1], books.shape[0], books.shape[1]
    row, ids, norm, v = batch.column("row").to_numpy(), batch.column("id").to_numpy(), batch.column("norm").to_numpy(), matrix(batch.column("v"), books.shape[2])
    codes = np.frombuffer(b"".join(batch.column("codes").to_pylist()), np.uint8).reshape(len(row), -1).astype(np.intp)
    if count % 2:
        codes = np.concatenate([codes, np.zeros((len(row), 1), np.intp)], axis=1)
    codes = np.ascontiguousarray((codes[:, ::2] * words + codes[:, 1::2]).T)
    far = lengths(queries) > limit
    short = shortened(queries, limit)
    for q in range(len(own)):
        if far[q] or len(row) <= rerank + 1:
            near = np.arange(len(row))  # nothing to choose, or a query that codes cannot tell apart
        else:
            table = pair_tables(short[q], books)
            approx = norm - 2 * sum(table[p].take(codes[p]) for p in range(len(codes)))
            near = np.flatnonzero(approx <= np.partition(approx, rerank)[rerank])
            if len(near) > rerank + 1:
                near = near[np.lexsort((ids[near], approx[near]))[: rerank + 1]]
        near = near[row[near] != own[q]]
        score = np.append(held[q][0], lengths(v[near] - queries[q]))
        found, rows = np.append(held[q][1], ids[near]), np.append(held[q][2], row[near])
        best = np.lexsort((rows, found, score))[:k]
        held[q] = score[best], found[best], rows[best]


def search(index: DataFrame, own: np.ndarray, ids: np.ndarray, queries: np.ndarray, books: np.ndarray, k: int, rerank: int, limit: float) -> DataFrame:
    """(query_id, rank, vec_id, score) of a block of queries. ``own`` are their rows in the index, which are no candidates; a task sends its ``k`` best for each."""
    shipped = index.sparkSession.sparkContext.broadcast((own, ids, queries, books))

    def run(batches):
        own, ids, queries, books = shipped.value
        held = [(np.empty(0), np.empty(0, np.int64), np.empty(0, np.int64))] * len(own)
        for batch in batches:
            for at in range(0, len(batch), PART):
                nearest_in(batch.slice(at, PART), (own, queries), books, k, rerank, limit, held)
        counts = [len(h[0]) for h in held]
        if sum(counts):
            columns = [np.repeat(own, counts), np.repeat(ids, counts), *(np.concatenate([h[j] for h in held]) for j in range(3))]
            yield pa.RecordBatch.from_arrays([pa.array(c) for c in columns], ["query", "query_id", "score", "vec_id", "row"])

    found = index.mapInArrow(run, "query bigint, query_id bigint, score double, vec_id bigint, row bigint")
    place = F.row_number().over(Window.partitionBy("query").orderBy("score", "vec_id", "row"))
    return found.withColumn("rank", place).where(F.col("rank") <= k).select("query_id", F.col("rank").cast("int").alias("rank"), "vec_id", "score")


def nearest(
    vectors: DataFrame, queries: DataFrame | Column, key: str = "vec_id", vector: str = "embedding", k: int = 10, rerank: int = 300, sample: int = SAMPLE, block: int = QUERY_BLOCK,
) -> DataFrame:
    """(query_id, rank, vec_id, score): the ``k`` nearest rows found for each query, by exact Euclidean distance.

    ``queries`` is a condition on the key of ``vectors``, whose rows then are no candidates of themselves, or a table of other vectors.
    """
    spark = vectors.sparkSession
    none = spark.createDataFrame([], "query_id bigint, rank int, vec_id bigint, score double")
    rows = usable(vectors, key, vector)
    dims = rows.groupBy(F.size("v").alias("dim")).count().orderBy(F.desc("count"), "dim").first()
    if dims is None:
        return none
    rows, dim = rows.where(F.size("v") == dims["dim"]), dims["dim"]
    taken = rows.orderBy(F.xxhash64("id"), "id", F.xxhash64("v")).limit(sample).toArrow()
    fitted = matrix(taken.column("v").combine_chunks(), dim)
    limit = LONG * float(np.median(lengths(fitted)))
    books = train(shortened(fitted, limit), words=min(WORDS, max(1, len(fitted) // 4)))
    index = cut(build_index(rows.withColumn("row", F.monotonically_increasing_id()), books, limit))
    if isinstance(queries, DataFrame):
        asked = usable(queries, key, vector).where(F.size("v") == dim).withColumn("row", -1 - F.monotonically_increasing_id())
    else:
        asked = index.withColumnRenamed("id", key).where(queries).withColumnRenamed(key, "id")
    asked = cut(asked.select("row", "id", "v"))
    blocks = max(1, -(-asked.count() // block))
    folder = shared_folder(spark, "nearest")
    for i in range(blocks):  # one block of queries is held at a time, whatever the size of the table
        part = asked.where(F.pmod(F.xxhash64("row"), F.lit(blocks)) == i).orderBy("row").toArrow()
        own, ids = part.column("row").to_numpy(), part.column("id").to_numpy()
        held = matrix(part.column("v").combine_chunks(), dim) if len(own) else np.empty((0, dim))
        search(index, own, ids, held, books, k, rerank, limit).write.mode("append").parquet(folder)
    return spark.read.schema(none.schema).parquet(folder)
