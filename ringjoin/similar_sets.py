"""Sets of words that are alike (Jaccard similarity), over a whole table and without a window.

Sets that similar share a word among their rarest ``size - ceil(similar * size) + 1`` ones, so those words are the join key. What is exchanged
for that is hashes and places in the order, not words; the place of a shared word bounds what the sets can have in common, and most pairs that share
a word by chance end there, inside the join. Sketches end most of the rest. The words themselves go to where the pairs that are left are compared, once for all pairs of a set
that have the same leader (the smallest id that a set has met).
"""

from __future__ import annotations

from collections.abc import Iterator
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, functions as F

from ringjoin.operators.surface import shared

BUCKETS = 1 << 21  # of the word counts that give the order; they reach the driver and every task
SKETCH = 16  # longs of a sketch
TOGETHER = 20_000  # pairs that are compared in one place, about


def bucket_counts(hashed: DataFrame) -> np.ndarray:
    """``(hashes)`` -> how often words of a bucket occur. Any order of the words would do; with this one words in few sets come first."""
    per = hashed.select(F.explode("hashes").alias("h")).groupBy(F.col("h").bitwiseAND(F.lit(BUCKETS - 1)).cast("int").alias("bucket")).agg(F.count("*").alias("n")).toArrow()
    out = np.zeros(BUCKETS, np.int64)
    out[per["bucket"].to_numpy()] = per["n"].to_numpy()
    return np.minimum(out, np.iinfo(np.int32).max).astype(np.int32)


def rarest(hashed: DataFrame, similar: float) -> DataFrame:
    """``(id, n, hashes)`` -> ``(id, n, k, sketch, skipped, keys)``: the key of the whole set, a sketch of it, and the rarest words in the common order.
    Those alone in their bucket, ``skipped`` at the front, have nobody to meet. A sketch has a bit for each class of words, set where the set
    holds an odd number of them: two sets differ in at least as many words as their sketches in bits."""
    often = hashed.sparkSession.sparkContext.broadcast(bucket_counts(hashed))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        count = often.value
        for b in batches:
            column = b.column(2)
            flat, at = column.values.to_numpy(), column.offsets.to_numpy()
            c = count[flat[at[0] : at[-1]] & (BUCKETS - 1)]
            whole, sketches, keys, skipped = [], np.zeros((b.num_rows, SKETCH), np.int64), [], []
            for i, n in enumerate(b.column(1).to_pylist()):
                h, o = flat[at[i] : at[i + 1]], c[at[i] - at[0] : at[i + 1] - at[0]]
                whole.append(h.sum())  # wraps
                odd = np.bincount(h >> 40 & (64 * SKETCH - 1), minlength=64 * SKETCH) & 1
                sketches[i] = np.packbits(odd.astype(np.uint8)).view(np.int64)
                first = np.lexsort((h, o))[: n - int(np.ceil(n * similar - 1e-9)) + 1]
                alone = int((o[first] == 1).sum())
                keys.append(h[first[alone:]])
                skipped.append(alone)
            ends = np.cumsum([0, *map(len, keys)], dtype=np.int32)
            lists = pa.ListArray.from_arrays(pa.array(ends), pa.array(np.concatenate([*keys, np.zeros(0, np.int64)])))
            marks = pa.ListArray.from_arrays(pa.array(np.arange(0, b.num_rows * SKETCH + 1, SKETCH, np.int32)), pa.array(sketches.ravel()))
            yield pa.RecordBatch.from_arrays([*b.columns[:2], pa.array(whole, pa.int64()), marks, pa.array(skipped, pa.int32()), lists], ["id", "n", "k", "sketch", "skipped", "keys"])

    return hashed.mapInArrow(run, "id long, n int, k long, sketch array<long>, skipped int, keys array<long>")


def candidates(own: DataFrame, similar: float) -> DataFrame:
    """``(id, n, sketch, skipped, keys)`` -> ``(id_0, id_1)``, different: pairs that share a key at places that leave room for the similarity (the first
    key that two alike sets share always does) and whose sketches do not differ in too many bits."""
    rare = own.select("id", "n", "skipped", F.posexplode("keys").alias("place", "key")).select("id", "n", (F.col("n") - F.col("skipped") - F.col("place")).alias("rest"), "key")
    a, b = (rare.select("key", *[F.col(c).alias(f"{c}_{i}") for c in ("id", "n", "rest")]) for i in (0, 1))
    sized = F.least("n_0", "n_1") >= F.greatest("n_0", "n_1") * similar - 1e-6
    room = F.least("rest_0", "rest_1") >= (F.col("n_0") + F.col("n_1")) * (similar / (1 + similar)) - 1e-6
    met = a.join(b, (a["key"] == b["key"]) & (F.col("id_0") < F.col("id_1")) & sized & room).select("id_0", "id_1").distinct()
    for i in (0, 1):
        met = met.join(own.select(F.col("id").alias(f"id_{i}"), F.col("n").alias(f"n_{i}"), F.col("sketch").alias(f"sketch_{i}")), f"id_{i}")
    differ = reduce(lambda x, y: x + y, [F.bit_count(F.col("sketch_0")[i].bitwiseXOR(F.col("sketch_1")[i])) for i in range(SKETCH)])
    return met.where(differ <= (F.col("n_0") + F.col("n_1")) * ((1 - similar) / (1 + similar)) + 1e-6).select("id_0", "id_1")


def placed(met: DataFrame, together: int) -> DataFrame:
    """``(id_0, id_1)`` with a ``(leader, slot)`` each; what meets at one leader is dealt over a grid of slots."""
    both = met.select(F.col("id_0").alias("id"), F.col("id_1").alias("other")).union(met.select("id_1", "id_0"))
    led = both.groupBy("id").agg(F.min("other").alias("other")).select(F.col("id").alias("id_0"), F.least("id", "other").alias("leader"))
    pairs = met.join(led, "id_0")
    side = pairs.groupBy("leader").agg(F.ceil(F.sqrt(F.count("*") / F.lit(together))).cast("int").alias("side"))
    deal = lambda c: F.pmod(F.xxhash64(c), F.col("side")).cast("int")
    return pairs.join(side, "leader").select("leader", (deal("id_0") * F.col("side") + deal("id_1")).alias("slot"), "id_0", "id_1")


def compared(met: DataFrame, sets: DataFrame, similar: float, together: int = TOGETHER) -> DataFrame:
    """The pairs of ``met`` whose words are alike."""
    pairs = placed(met, together)
    wanted = pairs.select("leader", "slot", F.col("id_0").alias("id")).union(pairs.select("leader", "slot", "id_1")).distinct()
    sent = wanted.join(sets.select("id", F.array_join("words", " ").cast("binary").alias("words")), "id").select(F.col("leader").alias("at"), F.col("slot").alias("part"), "id", "words")

    def run(pairs: pa.Table, words: pa.Table) -> pa.Table:
        row = {x: i for i, x in enumerate(words["id"].to_pylist())}
        held, out, last, one = words["words"].combine_chunks(), [], None, set()
        for x, y in sorted(zip(pairs["id_0"].to_pylist(), pairs["id_1"].to_pylist(), strict=True)):
            if x != last:
                last, one = x, set(held[row[x]].as_py().split(b" "))
            two = held[row[y]].as_py().split(b" ")
            both = len(one.intersection(two))
            if both / (len(one) + len(two) - both) >= similar:
                out.append((x, y))
        return pa.table({"id_0": pa.array([x for x, _ in out], pa.int64()), "id_1": pa.array([y for _, y in out], pa.int64())})

    return pairs.groupBy("leader", "slot").cogroup(sent.groupBy("at", "part")).applyInArrow(run, "id_0 long, id_1 long")


def kept(spark: SparkSession, rows: DataFrame, label: str) -> DataFrame:
    """Written and read again; the shuffle files of the job go when it is written."""
    at, free = shared(spark, label), "spark.sql.classic.shuffleDependency.fileCleanup.enabled"
    before = spark.conf.get(free, None)
    spark.conf.set(free, "true")
    try:
        rows.write.parquet(at)
    finally:
        spark.conf.unset(free) if before is None else spark.conf.set(free, before)
    return spark.read.schema(rows.schema).parquet(at)


def alike_sets(sets: DataFrame, similar: float = 0.8) -> DataFrame:
    """``(id, words)``, words different and without spaces -> ``(link, id_0, id_1)``: 'same' from the smallest id of equal word sets to the others,
    'alike' between such smallest ids of similar sets."""
    spark = sets.sparkSession
    sets = sets.where(F.size("words") > 0)
    hashed = sets.select("id", F.size("words").alias("n"), F.transform("words", lambda w: F.xxhash64(w)).alias("hashes"))
    rows = kept(spark, rarest(hashed, similar), "rarest")
    least = rows.groupBy("k", "n").agg(F.min("id").alias("first"))
    same = rows.join(least, ["k", "n"]).where("id <> first").select(F.lit("same").alias("link"), F.col("first").alias("id_0"), F.col("id").alias("id_1"))
    own = rows.join(least.select(F.col("first").alias("id")), "id", "left_semi")
    met = kept(spark, candidates(own, similar), "met")
    return same.union(compared(met, sets, similar).select(F.lit("alike").alias("link"), "id_0", "id_1"))
