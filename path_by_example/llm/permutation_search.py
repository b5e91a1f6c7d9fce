"""Nearest neighbours by largest inner product through a permutation index.

A bounded sample of vectors serves as pivots. Every vector is represented by the order of its
nearest pivots and posted, with the place of each pivot in that order, in the inverted files of
those pivots. A query reads the files of its own nearest pivots; the places found there give the
footrule distance between its order and every posted one, the nearest share of the rows by footrule
are candidates, and candidates are ranked by their exact inner product in double precision.

So that order by inner product is order by distance, vectors are extended by one coordinate that
makes their norms equal (queries get 0 there). Rows are dealt in blocks of bounded size, and the files are
a written table keyed by block and pivot: a file has one byte for each row of its block, as a quarter of
the rows post any pivot. Queries are dealt in groups of bounded size; a task reads, of one block, the files
of the pivots that its group's queries are near to, and reranks a share of the block's rows.

The share is one of each block because vectors without structure leave no choice: measured on the given
ones, the true neighbours are spread so far down the footrule order that a candidate count which does not
grow with the table loses them. So work grows with rows times queries; a file's bytes are what is cheap.

Parameters: ``n_pivots`` pivots out of ``sample_rows`` rows with the smallest key hash, ``prefix``
nearest pivots a vector, ``share`` of each block reranked, all ties at its end included.

Defined results: vectors that are null, empty, zero, or hold null or non-finite components take no
part, nor do rows without an id, nor vectors of another length than the most common one (the longer, on
ties). Rows with the query's id are its own; an id that several rows hold is answered, and found, once a
row. Equal scores rank by smaller id. Fewer candidates than k give fewer rows. Other columns are not read.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from path_by_example.llm.storage import table, written

K, QUERY_EVERY = 20, 20
N_PIVOTS, SAMPLE_ROWS, PREFIX, SHARE = 256, 1024, 64, 0.15
BLOCK_ROWS, QUERY_ROWS, LEAST = 4096, 4096, 200


def usable_vectors(df: DataFrame, key: str, vector: str) -> DataFrame:
    """(id, v array<double>) of the rows that take part."""
    wide = df.select(F.col(key).cast("long").alias("id"), F.col(vector).cast("array<double>").alias("v"))
    finite = lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < F.lit(float("inf")))
    sound = wide.filter(F.col("id").isNotNull() & F.col("v").isNotNull() & F.forall("v", finite) & F.exists("v", lambda x: x != 0))
    common = sound.groupBy(F.size("v").alias("d")).count().orderBy(F.desc("count"), F.desc("d")).first()
    return sound.filter(F.size("v") == (common["d"] if common else 0))


def pivot_vectors(rows: DataFrame, n_pivots: int = N_PIVOTS, sample_rows: int = SAMPLE_ROWS) -> np.ndarray:
    """Distinct vectors of the sample, extended; the last column completes norms to the largest one."""
    drawn = rows.orderBy(F.xxhash64("id"), "id").limit(sample_rows).collect()
    vectors = list(dict.fromkeys(tuple(r.v) for r in drawn))[:n_pivots]
    return np.array(vectors, dtype=np.float64)


def nearest_pivots(x: np.ndarray, rest: np.ndarray, pivots: np.ndarray, prefix: int) -> np.ndarray:
    """Row by row the numbers of the ``prefix`` nearest pivots, nearest first."""
    near = x @ pivots[:, :-1].T + rest[:, None] * pivots[:, -1]
    if prefix < near.shape[1]:
        some = np.argpartition(-near, prefix - 1, axis=1)[:, :prefix]
        return np.take_along_axis(some, np.argsort(-np.take_along_axis(near, some, 1), axis=1, kind="stable"), 1)
    return np.argsort(-near, axis=1, kind="stable")


def _matrix(column: pa.ChunkedArray) -> np.ndarray:
    flat = column.combine_chunks()
    values = flat.flatten().to_numpy(zero_copy_only=False)
    return values.reshape(len(flat), -1) if len(flat) else np.zeros((0, 0))


def posted(orders: np.ndarray, n_pivots: int) -> np.ndarray:
    """The inverted files of a block, one row a pivot: prefix - place for every row of the block, 0 where it does not post the pivot."""
    n, prefix = orders.shape
    files = np.zeros((n_pivots, n), np.uint8)
    files[orders, np.arange(n)[:, None]] = np.arange(prefix, 0, -1, dtype=np.uint8)
    return files


def closeness(files: np.ndarray, prefix: int) -> np.ndarray:
    """A constant minus half the footrule distance, for every row of a block: shared pivots add the smaller weight.

    ``files``: those of a query's nearest pivots, nearest first.
    """
    return np.minimum(files, np.arange(prefix, 0, -1, dtype=np.uint8)[:, None]).sum(axis=0, dtype=np.uint16)


def inverted_files(rows: DataFrame, pivots: np.ndarray, prefix: int, largest: float, n_blocks: int) -> DataFrame:
    """(block, pivot, file): the files of every block and, as pivots -1 and -2, its ids and its vectors."""
    shared = rows.sparkSession.sparkContext.broadcast(pivots)
    blocked = rows.select("id", "v", _deal(n_blocks, 1).alias("block"))

    def build(part: pa.Table) -> pa.Table:
        ids, x = part.column("id").to_numpy(), _matrix(part.column("v"))
        files = posted(nearest_pivots(x, np.sqrt(np.maximum(largest - (x**2).sum(1), 0)), shared.value, prefix), len(shared.value))
        numbers = [-1, -2, *np.flatnonzero(files.any(axis=1))]
        content = [ids.astype("<i8").tobytes(), x.astype("<f8").tobytes(), *(files[p].tobytes() for p in numbers[2:])]
        block = part.column("block")[0].as_py()
        return pa.table({"block": pa.array([block] * len(numbers), pa.int32()), "pivot": pa.array(numbers, pa.int32()), "file": pa.array(content, pa.binary())})

    return blocked.groupBy("block").applyInArrow(build, "block int, pivot int, file binary")


def _deal(n: int, salt: int) -> Column:
    return F.pmod(F.xxhash64("id", F.lit(salt)), F.lit(n)).cast("int")


def _every(n: int) -> Column:
    return F.explode(F.sequence(F.lit(0), F.lit(n - 1)))


def best_of(near: np.ndarray, x: np.ndarray, ids: np.ndarray, vector: np.ndarray, k: int) -> tuple[np.ndarray, np.ndarray]:
    """Ids and exact products of the k best of the rows ``near``: a fast product rules out, a plain one decides."""
    rows = x[near]
    if len(near) > k:
        rough = rows @ vector
        least = np.partition(rough, len(rough) - k)[len(rough) - k]
        slack = 1e-12 * float(np.abs(vector).sum()) * float(np.abs(rows).max(initial=0.0))
        some = rough >= least - slack
        near, rows = near[some], rows[some]
    score = (rows * vector).sum(axis=1)
    best = np.lexsort((ids[near], -score))[:k]
    return ids[near][best], score[best]


def search(rows: DataFrame, is_query: Column, k: int = K, n_pivots: int = N_PIVOTS, prefix: int = PREFIX, share: float = SHARE) -> DataFrame:
    """(query_id, rank, vec_id, score): the k best rows found for each row of ``rows`` (id, v) where ``is_query``."""
    spark = rows.sparkSession
    out = "query_id long, vec_id long, score double"
    size = rows.agg(F.count(F.lit(1)).alias("n"), F.count(F.when(is_query, 1)).alias("q"), F.max(F.aggregate("v", F.lit(0.0), lambda s, x: s + x * x)).alias("m")).first()
    if not size.q:
        return spark.createDataFrame([], f"query_id long, rank int, {out[15:]}")
    largest = float(size.m)
    drawn = pivot_vectors(rows, n_pivots)
    pivots = np.hstack([drawn, np.sqrt(np.maximum(largest - (drawn**2).sum(1), 0))[:, None]])
    length = min(prefix, len(pivots), 255)
    n_blocks, n_groups = -(-size.n // BLOCK_ROWS), -(-size.q // QUERY_ROWS)
    files = written(inverted_files(rows, pivots, length, largest, n_blocks), "inverted")

    shared = spark.sparkContext.broadcast(pivots)
    asked = rows.filter(is_query).select("id", "v", _deal(n_groups, 2).alias("group"))

    def ordered(batches):
        for batch in batches:
            q = _matrix(pa.chunked_array([batch.column(1)]))
            order = nearest_pivots(q, np.zeros(len(q)), shared.value, length).astype(np.int32) if len(q) else np.zeros((0, length), np.int32)
            yield pa.RecordBatch.from_arrays([*batch.columns, pa.ListArray.from_arrays(np.arange(0, order.size + 1, length, dtype=np.int32), order.ravel())], ["id", "v", "group", "pivots"])

    queries = written(asked.mapInArrow(ordered, "id long, v array<double>, group int, pivots array<int>"), "queries")
    # a group reads the files of its own queries' pivots only, and of every block its ids and vectors
    read = queries.select("group", F.explode("pivots").alias("pivot")).distinct()
    both = spark.createDataFrame([(-1,), (-2,)], "pivot int").select(_every(n_groups).alias("group"), "pivot")
    lists = files.join(read.unionByName(both), "pivot")

    def answer(left: pa.Table, right: pa.Table) -> pa.Table:
        content = dict(zip(left.column("pivot").to_pylist(), left.column("file"), strict=True))
        found: list[tuple[np.ndarray, np.ndarray, np.ndarray]] = []
        if content and len(right):
            take = lambda key, kind: np.frombuffer(content[key].as_buffer(), kind)
            ids = take(-1, "<i8")
            x = take(-2, "<f8").reshape(len(ids), -1)
            place = {p: i for i, p in enumerate(p for p in content if p >= 0)}
            held = np.stack([take(p, np.uint8) for p in place] + [np.zeros(len(ids), np.uint8)])
            row_of = np.full(len(pivots), len(place))
            row_of[list(place)] = list(place.values())
            wanted = min(len(ids), max(LEAST, int(np.ceil(share * len(ids)))))
            orders = _matrix(right.column("pivots"))
            for one, vector, order in zip(right.column("id").to_numpy(), _matrix(right.column("v")), orders, strict=True):
                close = closeness(held[row_of[order]], length)
                cutoff = np.partition(close, len(close) - wanted)[len(close) - wanted]
                near = np.flatnonzero((close >= cutoff) & (ids != one))
                best, score = best_of(near, x, ids, vector, k)
                found.append((np.full(len(best), one), best, score))
        columns = [np.concatenate(c) for c in zip(*found, strict=True)] if found else [np.zeros(0, "i8"), np.zeros(0, "i8"), np.zeros(0)]
        return pa.table(dict(zip(("query_id", "vec_id", "score"), columns, strict=True)))

    everywhere = queries.select("id", "v", "pivots", F.col("group").alias("of_group")).withColumn("of_block", _every(n_blocks))
    local = lists.groupBy("block", "group").cogroup(everywhere.groupBy("of_block", "of_group")).applyInArrow(answer, out)
    best = Window.partitionBy("query_id").orderBy(F.desc("score"), "vec_id")
    return local.withColumn("rank", F.row_number().over(best)).filter(F.col("rank") <= k).select("query_id", "rank", "vec_id", "score")


def op1_permutation(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = written(usable_vectors(table(spark, sf_dir, "embeddings"), "vec_id", "embedding"), "vectors")
    return search(rows, F.col("id") % QUERY_EVERY == 0)
