"""Operator 6: embedding near-duplicates by random-hyperplane signs, exact cosines and connected components.

Equal vectors of a label become one vector with a count. Every vector is hashed by the signs of ``BITS`` random projections in each
of ``TABLES`` tables; those that share a bucket are compared exactly in double precision, blockwise, inside the task that holds
the bucket. A pair is judged in the first table where it meets, so links are counted once without listing any pair; what leaves a task is a count
per vector and one star per connected part of the bucket. Buckets over ``BLOCK`` vectors are dealt out as pairs of blocks.

Recall: a pair at the threshold meets in a table with chance (1 - angle/pi)^BITS; all tables miss it with chance below 1e-4, and a
closer pair with far less.

Defined cases: vectors that are null, zero or hold null or non-finite components, and rows without a label, link with nothing;
vectors of different lengths never link; repeated rows are vectors of their own and link with each other; an empty table gives no rows.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, functions as F

from ringjoin.llm.components import connected_components
from ringjoin.llm.scratch import Scratch
from ringjoin.llm.top_k import usable

COSINE = 0.93
BITS = 12  # at most 15: a hash is a short
TABLES = 44
BLOCK = 1024
SEED = 77
PAIRS_AT_ONCE = 1 << 18


def planes(width: int, tables: int = TABLES, bits: int = BITS, seed: int = SEED) -> np.ndarray:
    return np.random.default_rng([seed, width]).standard_normal((width, tables * bits))


def sign(vectors: DataFrame, tables: int = TABLES, bits: int = BITS) -> DataFrame:
    """``(rep, label, n, v)`` -> the same with ``signs array<short>``: one hash of the vector for each table."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        place = (1 << np.arange(bits)).astype(np.int64)
        for b in batches:
            widths, flat = b.column(3).value_lengths().to_numpy(), b.column(3).flatten().to_numpy().astype(np.float64)
            starts = np.concatenate([[0], np.cumsum(widths)])
            out = np.zeros((b.num_rows, tables), np.int16)
            for w in np.unique(widths):
                at = np.flatnonzero(widths == w)
                x = flat[(starts[at][:, None] + np.arange(w)).ravel()].reshape(len(at), w)
                x = x / np.abs(x).max(axis=1, keepdims=True)
                out[at] = ((x @ planes(int(w), tables, bits) > 0).reshape(len(at), tables, bits) @ place).astype(np.int16)
            signs = pa.ListArray.from_arrays(np.arange(0, out.size + 1, tables, dtype=np.int32), out.ravel())
            yield pa.RecordBatch.from_arrays([*b.columns, signs], [*b.schema.names, "signs"])

    kinds = ", ".join(f"{f.name} {f.dataType.simpleString()}" for f in vectors.schema)
    return vectors.mapInArrow(run, f"{kinds}, signs array<short>")


def _pairs(key: np.ndarray, block: np.ndarray, cross: np.ndarray) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """Index pairs inside runs of equal keys, a bounded number at a time; in a run that holds two blocks only those across."""
    n = len(key)
    starts = np.flatnonzero(np.concatenate([[True], key[1:] != key[:-1]]))
    ends = np.repeat(np.concatenate([starts[1:], [n]]), np.diff(np.concatenate([starts, [n]])))
    partners = ends - 1 - np.arange(n)
    done = np.concatenate([[0], np.cumsum(partners)])
    at = 0
    while at < n:
        to = max(at + 1, int(np.searchsorted(done, done[at] + PAIRS_AT_ONCE, "right")) - 1)
        i = np.repeat(np.arange(at, to), partners[at:to])
        j = i + 1 + np.arange(len(i)) - np.repeat(done[at:to] - done[at], partners[at:to])
        keep = ~cross[i] | (block[i] != block[j])
        if keep.any():
            yield i[keep], j[keep]
        at = to


def _stars(a: np.ndarray, b: np.ndarray, n: int) -> np.ndarray:
    """Smallest index of each one's connected part."""
    part = np.arange(n)
    while True:
        low = np.minimum(part[a], part[b])
        new = part.copy()
        np.minimum.at(new, a, low)
        np.minimum.at(new, b, low)
        new = new[new]
        if (new == part).all():
            return part
        part = new


def _whole_buckets(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.Table]:
    """Tables that never part a bucket: the last key of a batch, perhaps unfinished, waits for the next one."""
    rest: list[pa.RecordBatch] = []
    for b in batches:
        if not b.num_rows:
            continue
        key = b.column(b.schema.get_field_index("key")).to_numpy()
        others = np.flatnonzero(key != key[-1])
        last = int(others[-1]) + 1 if len(others) else 0  # from here on the last key
        if rest and (last or rest[-1].column(b.schema.get_field_index("key"))[-1].as_py() != key[0]):
            yield pa.Table.from_batches([*rest, b.slice(0, last)])
            rest, b = [], b.slice(last)
        elif last:
            yield pa.Table.from_batches([b.slice(0, last)])
            b = b.slice(last)
        rest.append(b)
    if rest:
        yield pa.Table.from_batches(rest)


def links_in_buckets(dealt: DataFrame, cosine: float) -> DataFrame:
    """Rows ``(key, tab, block, cross, rep, n, v, signs)`` sorted by key -> ``(u, links, v)``: how many vectors link with u here, and
    the smallest id of u's connected part of the bucket."""

    def judge(t: pa.Table, width: int):
        get = lambda c: t.column(c).combine_chunks()
        rep, count, table, key, block = (get(c).to_numpy() for c in ("rep", "n", "tab", "key", "block"))
        cross, signs = get("cross").to_numpy(zero_copy_only=False), get("signs").flatten().to_numpy().reshape(len(rep), -1)
        x = get("v").flatten().to_numpy().astype(np.float64).reshape(len(rep), width)
        x = x / np.abs(x).max(axis=1, keepdims=True)
        norm, links, found = np.sqrt(np.einsum("ij,ij->i", x, x)), np.zeros(len(rep), np.int64), []
        for i, j in _pairs(key, block, cross):
            good = np.einsum("ij,ij->i", x[i], x[j]) >= cosine * norm[i] * norm[j]
            i, j = i[good], j[good]
            met = ((signs[i] == signs[j]) & (np.arange(signs.shape[1]) < table[i][:, None])).any(axis=1)
            i, j = i[~met], j[~met]
            np.add.at(links, i, count[j])
            np.add.at(links, j, count[i])
            found.append((i, j))
        i, j = (np.concatenate([f[k] for f in found]) if found else np.zeros(0, np.int64) for k in (0, 1))
        hit = np.unique(np.concatenate([i, j]))
        order = np.argsort(rep, kind="stable")
        rank = np.empty_like(order)
        rank[order] = np.arange(len(order))
        part = rep[order[_stars(rank[i], rank[j], len(rep))[rank[hit]]]]
        return pa.RecordBatch.from_arrays([pa.array(rep[hit]), pa.array(links[hit]), pa.array(part)], ["u", "links", "v"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for t in _whole_buckets(batches):
            widths = t.column("v").combine_chunks().value_lengths().to_numpy()
            for w in np.unique(widths):
                yield judge(t.take(pa.array(np.flatnonzero(widths == w))), int(w))

    return dealt.mapInArrow(run, "u long, links long, v long")


def vector_links(rows: DataFrame, scratch: Scratch, cosine: float = COSINE, tables: int = TABLES, bits: int = BITS, block: int = BLOCK) -> DataFrame:
    """``(vec_id long, embedding array<float|double>, label)`` -> ``(vec_id, n_links, component_id, kept)``, a row for each row."""
    v = F.col("embedding")
    good = F.col("vec_id").isNotNull() & F.col("label").isNotNull() & usable(v) & F.exists(v, lambda x: x != 0)
    tagged = rows.select("vec_id", "label", F.xxhash64(F.lit(1), v).alias("g1"), F.xxhash64(F.lit(2), v).alias("g2"), F.coalesce(good, F.lit(False)).alias("good"), v.alias("v"))
    groups = scratch.keep(tagged.where("good").groupBy("label", "g1", "g2").agg(F.min("vec_id").alias("rep"), F.count("*").alias("n"), F.first("v").alias("v")), "groups")
    signed = scratch.keep(sign(groups.select("rep", "label", "n", "v"), tables, bits), "signs")
    put = signed.select("rep", "n", "v", "signs", "label", F.posexplode("signs").alias("tab", "s")).withColumn("bucket", F.xxhash64("label", F.size("v"), "tab", "s"))
    hot = scratch.keep(put.groupBy("bucket").agg(F.count("*").alias("m")).where(F.col("m") > block).select("bucket", F.ceil(F.col("m") / block).cast("int").alias("blocks")), "hot")
    put = put.join(hot, "bucket", "left").withColumn("block", F.coalesce(F.pmod(F.xxhash64("rep", F.lit(9)), F.col("blocks")), F.lit(0)).cast("int"))
    put = put.withColumn("with", F.explode(F.sequence(F.lit(0), F.coalesce("blocks", F.lit(1)) - 1))).withColumn("cross", F.col("with") != F.col("block"))
    key = F.when(F.col("blocks").isNull(), F.col("bucket")).otherwise(F.xxhash64("bucket", F.least("with", "block"), F.greatest("with", "block")))
    dealt = put.select(key.alias("key"), F.col("tab").cast("int").alias("tab"), "block", "cross", "rep", "n", "v", "signs")
    found = scratch.keep(links_in_buckets(dealt.repartition("key").sortWithinPartitions("key"), cosine), "links")
    edges = found.where("u <> v").select("u", "v")
    parts = connected_components(edges, scratch)
    counts = found.groupBy("u").agg(F.sum("links").alias("links"))
    known = groups.drop("v").join(counts, F.col("rep") == F.col("u"), "left").drop("u").join(parts, F.col("rep") == F.col("node"), "left").drop("node")
    known = scratch.keep(known.select("label", "g1", "g2", (F.coalesce("links", F.lit(0)) + F.col("n") - 1).alias("n_links"), F.coalesce("component", "rep").alias("component_id"), F.lit(True).alias("good")), "known")
    scratch.drop("groups", "signs", "hot", "links", "cc*")
    out = tagged.drop("v").join(known, ["label", "g1", "g2", "good"], "left")
    out = out.select("vec_id", F.coalesce("n_links", F.lit(0)).cast("long").alias("n_links"), F.coalesce("component_id", "vec_id").alias("component_id"))
    return out.withColumn("kept", F.col("vec_id").eqNullSafe(F.col("component_id")))


def op6_vector_dedup(spark, sf_dir: str) -> DataFrame:
    rows = spark.read.parquet(f"{sf_dir}/embeddings.parquet").select("vec_id", "embedding", "label")
    return vector_links(rows, Scratch(spark, "vectors"))


ORACLE = """
WITH RECURSIVE good AS (
  SELECT vec_id, label, list_transform(embedding, lambda x: CAST(x AS DOUBLE)) AS v FROM embeddings
  WHERE vec_id IS NOT NULL AND label IS NOT NULL AND embedding IS NOT NULL
    AND len(list_filter(embedding, lambda x: x IS NULL OR NOT isfinite(x))) = 0 AND len(list_filter(embedding, lambda x: x <> 0)) > 0
), links AS (
  SELECT a.vec_id AS u, b.vec_id AS v FROM good a JOIN good b
  ON a.label = b.label AND a.vec_id <> b.vec_id AND len(a.v) = len(b.v) AND list_cosine_similarity(a.v, b.v) >= 0.93
), reach(u, v) AS (
  SELECT vec_id, vec_id FROM good UNION SELECT r.u, l.v FROM reach r JOIN links l ON l.u = r.v
), least_of AS (SELECT u, min(v) AS c FROM reach GROUP BY u), n AS (SELECT u, count(*) AS k FROM links GROUP BY u)
SELECT e.vec_id, coalesce(n.k, 0) AS n_links, coalesce(c.c, e.vec_id) AS component_id, coalesce(c.c, e.vec_id) = e.vec_id AS kept
FROM embeddings e LEFT JOIN n ON n.u = e.vec_id LEFT JOIN least_of c ON c.u = e.vec_id
"""
