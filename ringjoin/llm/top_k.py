"""Operator 10: exact top-k by inner product of integer vectors, in tiles.

Vectors are packed into tiles (candidates) and blocks (queries) of bounded size; each pair of a block and a tile is one matrix
product and a partial selection of k per query, and the lists of a query are merged in a tree with a bounded fan-in. Blocks meet
tiles by a broadcast where all blocks together stay below ``BROADCAST_BYTES``, else in a grid whose rows hold about ``GRID_TILES`` tiles and
whose columns hold about that many bytes of blocks: no key holds more, and each side is copied once for each row or column.

Defined cases: rows with a null id, a null vector or a null or non-finite component take no part; vectors meet only vectors of
their own length; equal scores go to the smaller id; repeated rows count each as candidates, once as a query; fewer than k
candidates give fewer rows, an empty table none.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, functions as F

from ringjoin.llm.scratch import Scratch

K = 20
SCALE = 64
TILE = 4096
BLOCK = 1024
MERGE = 64
BROADCAST_BYTES = 8 << 20
GRID_TILES = 32
PACKED = "n int, width int, ids binary, vectors binary"


def usable(vector: Column) -> Column:
    return vector.isNotNull() & F.forall(vector, lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < float("inf")))


def quantised(vector: Column, scale: int = SCALE) -> Column:
    return F.transform(vector, lambda x: F.floor(x.cast("double") * scale).cast("long"))


def pack(rows: DataFrame, size: int) -> DataFrame:
    """``(id, v array<long>)`` -> one row for each tile: ids and vectors as little-endian longs, widths apart."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        waiting: dict[int, list] = {}

        def tile(width: int, part: list) -> pa.RecordBatch:
            ids = np.concatenate([p[0] for p in part])
            vectors = np.concatenate([p[1] for p in part])
            return pa.RecordBatch.from_arrays([pa.array([len(ids)], pa.int32()), pa.array([width], pa.int32()), pa.array([ids.tobytes()]), pa.array([vectors.tobytes()])], ["n", "width", "ids", "vectors"])

        for b in batches:
            ids, lists = b.column(0).to_numpy(), b.column(1)
            widths, flat = lists.value_lengths().to_numpy(), lists.flatten().to_numpy()
            starts = np.concatenate([[0], np.cumsum(widths)])
            for w in np.unique(widths):
                at = np.flatnonzero(widths == w)
                part = flat[(starts[at][:, None] + np.arange(w)).ravel()].reshape(len(at), w) if w else np.zeros((len(at), 0), np.int64)
                for i in range(0, len(at), size):
                    hold = waiting.setdefault(int(w), [])
                    hold.append((ids[at[i : i + size]], part[i : i + size]))
                    if sum(len(p[0]) for p in hold) >= size:
                        yield tile(int(w), waiting.pop(int(w)))
        for w, hold in waiting.items():
            yield tile(w, hold)

    return rows.mapInArrow(run, PACKED)


def best_of_tile(q_ids, q, c_ids, c, k: int) -> list[tuple[int, np.ndarray, np.ndarray]]:
    """For each query the ids and scores of the k best rows of a tile, its own id left out, ties to the smaller id."""
    order = np.argsort(c_ids, kind="stable")
    c_ids, c = c_ids[order], c[order]
    big = max(int(np.abs(q).max(initial=0)), 1) * max(int(np.abs(c).max(initial=0)), 1) * max(q.shape[1], 1)
    scores = np.rint(q.astype(np.float64) @ c.T.astype(np.float64)).astype(np.int64) if big < 2**53 else q @ c.T
    out, n = [], len(c_ids)
    room = np.arange(n, 0, -1) - 1  # among equal scores the first row counts most
    for i, own in enumerate(q_ids):
        at = np.flatnonzero(c_ids != own)
        s = scores[i, at]
        if len(at) > k:
            if big < 2**48:
                top = np.argpartition(s * n + room[at], len(at) - k)[len(at) - k :]
            else:
                top = np.lexsort((c_ids[at], -s))[:k]
            at, s = at[top], s[top]
        if len(at):
            out.append((int(own), c_ids[at], s))
    return out


def top_k(queries: DataFrame, rows: DataFrame, scratch: Scratch, k: int = K) -> DataFrame:
    """``queries`` and ``rows`` of ``(id long, v array<long>)`` -> ``(query_id, rank, vec_id, score)``."""
    tiles = scratch.keep(pack(rows, TILE), "tiles")
    packed = scratch.keep(pack(queries.distinct(), BLOCK), "blocks").select(F.col("width"), F.col("ids").alias("q_ids"), F.col("vectors").alias("q_vectors"))
    size = packed.agg(F.coalesce(F.sum(F.octet_length("q_vectors") + F.octet_length("q_ids")), F.lit(0)).alias("b"), F.count("*").alias("n")).first()
    n_tiles = tiles.count()
    if size.b <= BROADCAST_BYTES:
        met = tiles.join(F.broadcast(packed), "width")
    else:  # a grid: a tile goes to each column of blocks, a block to each row of tiles
        columns, rows_ = max(1, -(-size.b // BROADCAST_BYTES)), max(1, -(-n_tiles // GRID_TILES))
        spread = lambda n: F.explode(F.sequence(F.lit(0), F.lit(n - 1)))
        dealt = lambda c, n: F.pmod(F.xxhash64(c), F.lit(n)).cast("int")
        left = tiles.withColumn("row", dealt("ids", rows_)).withColumn("column", spread(columns))
        met = left.join(packed.withColumn("column", dealt("q_ids", columns)).withColumn("row", spread(rows_)), ["width", "row", "column"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for r in range(b.num_rows):
                get = lambda c: b.column(b.schema.get_field_index(c))[r]
                w = get("width").as_py()
                ints = lambda c: np.frombuffer(get(c).as_buffer(), np.int64)
                q_ids, c_ids = ints("q_ids"), ints("ids")
                best = best_of_tile(q_ids, ints("q_vectors").reshape(len(q_ids), w), c_ids, ints("vectors").reshape(len(c_ids), w), k)
                lists = [[{"s": -int(s), "id": int(i)} for i, s in zip(*x[1:], strict=True)] for x in best]
                yield pa.RecordBatch.from_arrays([pa.array([x[0] for x in best], pa.int64()), pa.array(lists, pa.list_(pa.struct([("s", pa.int64()), ("id", pa.int64())])))], ["query_id", "top"])

    lists = met.mapInArrow(run, "query_id long, top array<struct<s:long,id:long>>")
    lists = lists.withColumn("part", F.pmod(F.xxhash64("query_id", "top"), F.lit(1 << 30)))
    merged = F.slice(F.array_sort(F.flatten(F.collect_list("top"))), 1, k).alias("top")
    while n_tiles > MERGE:  # a tree: MERGE lists at a time
        n_tiles = -(-n_tiles // MERGE)
        lists = lists.groupBy("query_id", F.pmod("part", F.lit(n_tiles)).alias("part")).agg(merged)
    lists = lists.groupBy("query_id").agg(merged)
    return lists.select("query_id", F.posexplode("top").alias("at", "x")).select("query_id", (F.col("at") + 1).alias("rank"), F.col("x.id").alias("vec_id"), (-F.col("x.s")).alias("score"))


def op10_top_k(spark, sf_dir: str) -> DataFrame:
    rows = spark.read.parquet(f"{sf_dir}/embeddings.parquet").where(F.col("vec_id").isNotNull() & usable(F.col("embedding")))
    rows = rows.select(F.col("vec_id").alias("id"), quantised(F.col("embedding")).alias("v"))
    return top_k(rows.where(F.col("id") % 20 == 0), rows, Scratch(spark, "topk"))


ORACLE = """
WITH good AS (
  SELECT vec_id, list_transform(embedding, lambda x: CAST(floor(64 * CAST(x AS DOUBLE)) AS BIGINT)) AS v FROM embeddings
  WHERE embedding IS NOT NULL AND len(list_filter(embedding, lambda x: x IS NULL OR NOT isfinite(x))) = 0
), scored AS (
  SELECT q.vec_id AS query_id, c.vec_id, CAST(list_sum(list_transform(range(1, len(q.v) + 1), lambda i: q.v[i] * c.v[i])) AS BIGINT) AS score
  FROM good q JOIN good c ON q.vec_id % 20 = 0 AND c.vec_id <> q.vec_id
), ranked AS (
  SELECT query_id, CAST(row_number() OVER (PARTITION BY query_id ORDER BY score DESC, vec_id) AS INTEGER) AS rank, vec_id, score FROM scored
)
SELECT query_id, rank, vec_id, score FROM ranked WHERE rank <= 20
"""
