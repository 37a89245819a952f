"""Operator 5: mixing sources to target weights by highest-quotient (Sainte-Laguë) apportionment. DataFrame functions only.

Words are dealt out in blocks of ``BLOCK_WORDS``. The blocks go to sources by the quotients target/(2k-1), then down a tree of seeded
shards (at most ``FANOUT`` children each, so no window holds more than that). A leaf shard lays its documents one after another in seeded
order and cuts them into blocks: a quota gives whole passes over the leaf first, the rest goes to blocks chosen in a seeded order (the
last one chosen may be used in part). Sources whose target is under ``FINE`` blocks are dealt out in blocks of one word, at every size of
the corpus, as half a block would be too much for them.

Defined cases: a null or empty text has size 0 and gives nothing; a null source is one more source, last in order; repeated
rows are documents of their own, in order of id, text and size; an empty table gives no rows; other columns are untouched.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window as W, functions as F

from ringjoin.llm.scratch import Scratch

WEIGHTS = (5, 2, 1)
CAP = 3
BLOCK_WORDS = 64
FINE = 100
SHARD_WORDS = 1 << 14
FANOUT = 64
SEED = 20_24


def word_count(text: str | Column) -> Column:
    """Runs of characters other than the six ASCII white-space characters; null counts 0."""
    return F.coalesce(F.regexp_count(F.col(text) if isinstance(text, str) else text, F.lit(r"[^\x20\x09-\x0D]+")), F.lit(0)).cast("long")


def targets(sources: DataFrame, weights: tuple[int, ...] = WEIGHTS, cap: int = CAP) -> DataFrame:
    """``(source, source_size)`` -> the same with ``target`` and ``total``: weighted shares, none above ``cap`` times the source.

    Sources stand in the order of cap/weight; one is capped exactly when its share of what those before it leave exceeds its cap.
    One row per source passes a single task.
    """
    in_order = W.orderBy(F.col("source").isNull(), "source")
    ranked = sources.withColumn("weight", F.element_at(F.array(*map(F.lit, weights)), (F.pmod(F.row_number().over(in_order) - 1, F.lit(len(weights))) + 1).cast("int")))
    everything = W.partitionBy()
    by_room = W.orderBy(F.col("source_size") * cap / F.col("weight"), F.col("source").isNull(), "source").rowsBetween(W.unboundedPreceding, -1)
    room = F.col("source_size") * cap
    before = ranked.select(
        "*",
        F.sum("source_size").over(everything).alias("total"),
        (F.sum("source_size").over(everything) - F.coalesce(F.sum(room).over(by_room), F.lit(0))).alias("left_words"),
        (F.sum("weight").over(everything) - F.coalesce(F.sum("weight").over(by_room), F.lit(0))).alias("left_weight"),
    ).withColumn("capped", F.col("weight") * F.col("left_words") > room * F.col("left_weight"))
    free_words = F.col("total") - F.sum(F.when(F.col("capped"), room).otherwise(0)).over(everything)
    free_weight = F.sum(F.when(~F.col("capped"), F.col("weight")).otherwise(0)).over(everything)
    target = F.when(F.col("capped"), room.cast("double")).otherwise(F.col("weight") * free_words.cast("double") / free_weight)
    return before.select("source", "source_size", "total", target.alias("target"))


def apportion(parts: DataFrame, group: list[str], item: list[str], votes: str, seats: str, out: str) -> DataFrame:
    """Seats of each group to its items by the highest quotients votes/(2k-1); ties to the smaller item.

    Two divisors bound every item's seats from below and above; only the seats between are ranked: at most twice as many
    rows as there are items.
    """
    within = W.partitionBy(*group)
    m, p = F.count("*").over(within), F.sum(votes).over(within)
    low = F.when(p <= 0, 0).otherwise(F.floor(F.col(votes) * F.greatest(F.col(seats) - m / 2, F.lit(0.0)) / p + 0.5) - 1)
    high = F.when(p <= 0, 0).otherwise(F.floor(F.col(votes) * (F.col(seats) + m / 2) / p + 0.5) + 1)
    bounded = parts.select("*", F.greatest(low, F.lit(0)).cast("long").alias("_low"), high.cast("long").alias("_high"))
    bounded = bounded.withColumn("_open", F.col(seats) - F.sum("_low").over(within))
    ks = F.when((F.col("_high") > F.col("_low")) & (F.col(votes) > 0), F.sequence(F.col("_low") + 1, F.col("_high"))).otherwise(F.array().cast("array<bigint>"))
    tried = bounded.withColumn("_k", F.explode_outer(ks)).withColumn("_q", F.col(votes) / (2 * F.col("_k") - 1))
    rank = F.row_number().over(W.partitionBy(*group).orderBy(F.col("_q").desc_nulls_last(), *item, "_k"))
    won = tried.withColumn("_won", (F.col("_k").isNotNull() & (rank <= F.col("_open"))).cast("long"))
    keys = [*dict.fromkeys([*group, *item])]
    return won.groupBy(*keys).agg((F.first("_low") + F.sum("_won")).alias(out))


def _won(aims: DataFrame, fine: bool) -> DataFrame:
    """``(source, _quota words)`` of the sources dealt out in single words (fine) or in blocks."""
    block = 1 if fine else BLOCK_WORDS
    small = F.col("target") < FINE * BLOCK_WORDS
    some = aims.where(small if fine else ~small).withColumn("_all", F.lit(0))
    some = some.withColumn("_seats", F.round(F.sum("target").over(W.partitionBy("_all")) / block).cast("long"))
    return apportion(some, ["_all"], ["source"], "target", "_seats", "_won").select("source", (F.col("_won") * block).alias("_quota"), F.lit(block).alias("_block"))


def _chosen(leaf: DataFrame, seed: int) -> DataFrame:
    """Leaves with what their quota gives: ``_passes`` over all of it, and ``_picked array<struct<at,take>>``, the blocks (by the word
    they begin at) that the rest goes to in a seeded order."""
    whole = F.when(F.col("_words") > 0, F.floor(F.col("_quota") / F.col("_words"))).otherwise(0).cast("long")
    split = leaf.withColumn("_passes", whole).withColumn("_rest", F.col("_quota") - F.col("_passes") * F.col("_words"))
    begins = F.sequence(F.lit(0).cast("long"), F.col("_words") - 1, F.lit(BLOCK_WORDS).cast("long"))
    cuts = split.withColumn("at", F.explode_outer(F.when(F.col("_rest") > 0, begins))).withColumn("len", F.least(F.lit(BLOCK_WORDS), F.col("_words") - F.col("at")))
    turn = W.partitionBy("source", "_leaf").orderBy(F.xxhash64(F.lit(seed + 2), "source", "_leaf", "at"), "at").rowsBetween(W.unboundedPreceding, -1)
    cuts = cuts.withColumn("take", F.least("len", F.col("_rest") - F.coalesce(F.sum("len").over(turn), F.lit(0))))
    picked = F.sort_array(F.collect_list(F.when(F.col("take") > 0, F.struct("at", "take"))))
    return cuts.groupBy("source", "_leaf").agg(F.first("_passes").alias("_passes"), picked.alias("_picked"))


def mix(docs: DataFrame, scratch: Scratch, weights: tuple[int, ...] = WEIGHTS, cap: int = CAP, seed: int = SEED) -> DataFrame:
    """``docs(doc_id, text, source, ...)`` -> the same rows with ``size, source_size, target, taken`` (words taken, repeats counted),
    ``_passes`` and ``_parts array<struct<at,take>>``: words of the text that come beside whole passes. Instead of ``text`` there may be ``size``
    and ``_text`` (a hash)."""
    added = ("size", "source_size", "target", "taken", "_passes", "_parts", "_text", "_key", "_leaf")
    own = [c for c in docs.columns if c not in added]
    rows = docs.select(*own, (F.col("size") if "text" not in own else word_count("text")).alias("size"), F.xxhash64(F.lit(seed), "doc_id", F.xxhash64("text") if "text" in own else F.col("_text")).alias("_key"))
    per_source = scratch.keep(rows.groupBy("source").agg(F.sum("size").alias("source_size")), "sources")
    most = per_source.agg(F.coalesce(F.max("source_size"), F.lit(0)).alias("most")).first().most
    depth, reach = 1, FANOUT
    while reach < -(-most // SHARD_WORDS):
        depth, reach = depth + 1, reach * FANOUT
    leaves = F.greatest(F.ceil(F.col("source_size") / SHARD_WORDS), F.lit(1)).cast("long")
    aims = targets(per_source, weights, cap)
    won = _won(aims, True).unionByName(_won(aims, False))
    sources = scratch.keep(_null_safe(aims, won, ["source"]).withColumn("_leaves", leaves), "targets")
    placed = _null_safe(rows, sources.drop("total", "_quota", "_block"), ["source"]).withColumn("_leaf", F.pmod(F.xxhash64(F.lit(seed + 1), "_key"), F.col("_leaves")))
    leaf = scratch.keep(placed.groupBy("source", "_leaf").agg(F.sum("size").alias("_words")), "leaves")
    quota = sources.select("source", F.expr("_quota div _block").alias("_blocks"), F.lit(0).cast("long").alias("_node0"))
    for level in range(1, depth + 1):
        at = lambda k: (F.floor(F.col("_leaf") / FANOUT ** (depth - k)) if k else F.lit(0)).cast("long")
        parts = leaf.select("source", at(level - 1).alias(f"_node{level - 1}"), at(level).alias(f"_node{level}"), "_words")
        parts = parts.groupBy("source", f"_node{level - 1}", f"_node{level}").agg(F.sum("_words").alias("_words"))
        parts = _null_safe(parts, quota, ["source", f"_node{level - 1}"])
        quota = apportion(parts, ["source", f"_node{level - 1}"], [f"_node{level}"], "_words", "_blocks", "_won").select("source", f"_node{level}", F.col("_won").alias("_blocks"))
    quota = _null_safe(leaf, quota.withColumnRenamed(f"_node{depth}", "_leaf"), ["source", "_leaf"])
    quota = _null_safe(quota, sources.select("source", "_block"), ["source"])
    quota = scratch.keep(quota.select("source", "_leaf", "_words", F.least(F.col("_blocks") * F.col("_block"), F.col("_words") * cap).alias("_quota")), "quotas")
    chosen = scratch.keep(_chosen(quota, seed), "chosen")
    scratch.drop("sources", "leaves", "quotas")
    # One key for the window and the join, so that texts move once.
    slot = F.concat(F.when(F.col("source").isNull(), F.lit("n")).otherwise(F.lit("v")), F.col("_leaf").cast("string"), F.lit(":"), F.coalesce("source", F.lit("")))
    before = W.partitionBy("_slot").orderBy("_key", "doc_id", "size").rowsBetween(W.unboundedPreceding, -1)
    dealt = placed.withColumn("_slot", slot).withColumn("_from", F.coalesce(F.sum("size").over(before), F.lit(0)))
    dealt = dealt.join(chosen.select(slot.alias("_slot"), "_passes", "_picked"), "_slot")
    mine = F.filter("_picked", lambda x: (x["at"] < F.col("_from") + F.col("size")) & (x["at"] + x["take"] > F.col("_from")))
    inside = lambda x: F.struct((F.greatest(x["at"], F.col("_from")) - F.col("_from")).alias("at"), (F.least(x["at"] + x["take"], F.col("_from") + F.col("size")) - F.greatest(x["at"], F.col("_from"))).alias("take"))
    dealt = dealt.withColumn("_parts", F.coalesce(F.transform(mine, inside), F.array().cast("array<struct<at:bigint,take:bigint>>")))
    taken = F.col("_passes") * F.col("size") + F.aggregate("_parts", F.lit(0).cast("long"), lambda n, x: n + x["take"])
    return dealt.select(*own, "size", "source_size", "target", taken.cast("long").alias("taken"), "_passes", "_parts")


def _null_safe(left: DataFrame, right: DataFrame, keys: list[str]) -> DataFrame:
    """Inner join on keys that may be null (one null key is one group): the null source is spelled out before joining."""
    mark = lambda d, pre: d.select("*", *[F.concat(F.when(F.col(k).isNull(), F.lit("n")).otherwise(F.lit("v")), F.coalesce(F.col(k).cast("string"), F.lit(""))).alias(f"_{pre}{i}") for i, k in enumerate(keys)])
    a, b = mark(left, "l"), mark(right, "r").drop(*keys)
    on = [F.col(f"_l{i}") == F.col(f"_r{i}") for i in range(len(keys))]
    for c in on[1:]:
        on[0] = on[0] & c
    return a.join(b, on[0]).drop(*[f"_{p}{i}" for p in "lr" for i in range(len(keys))])


def take_words(text: str, passes: str, parts: str, size: str) -> Column:
    """Texts that a document gives to the mix: whole copies, then one of its chosen words with the white space before them."""
    gaps = F.regexp_extract_all(F.col(text), F.lit(r"[\x20\x09-\x0D]*[^\x20\x09-\x0D]+"), F.lit(0))
    words = F.transform(parts, lambda x: F.array_join(F.slice(gaps, (x["at"] + 1).cast("int"), x["take"].cast("int")), ""))
    part = F.when(F.size(parts) > 0, F.array(F.array_join(words, ""))).otherwise(F.array().cast("array<string>"))
    return F.concat(F.array_repeat(F.col(text), F.when(F.col(size) > 0, F.col(passes)).otherwise(0).cast("int")), part)


def mixed_documents(docs: DataFrame, scratch: Scratch, **kw) -> DataFrame:
    """The mixed corpus in the columns of ``docs``: a document taken twice comes twice, one that is taken in part is cut."""
    out = mix(docs, scratch, **kw).where("taken > 0")
    out = out.withColumn("text", F.explode(take_words("text", "_passes", "_parts", "size")))
    if "n_chars" in docs.columns:
        out = out.withColumn("n_chars", F.length("text").cast("long"))
    return out.select(*docs.columns)


def op5_source_mix(spark, sf_dir: str) -> DataFrame:
    scratch = Scratch(spark, "mix")
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "source", "text")
    sized = scratch.keep(docs.select("doc_id", "source", word_count("text").alias("size"), F.xxhash64("text").alias("_text")), "sized")
    return mix(sized, scratch).select("doc_id", "size", "source_size", "target", "taken")
