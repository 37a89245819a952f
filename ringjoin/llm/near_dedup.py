"""Operator 2: near-duplicate documents by improved consistent weighted sampling over TF-IDF shingles.

Shingles are five consecutive words (runs of letters and digits, lower case). A shingle weighs (1 + ln tf) * idf. The idf falls with
the logarithm of the share of families that hold the shingle, from 1 at ``COMMON`` or one family (and below: two copies that differ in a word would
else weigh that word's own shingles many times as much as all they share) to ``LEAST_IDF``. A family is a document, but documents made
mostly of common shingles are one if these have the same least hash, and equal documents are one: a large group of copies counts about once
and is no boilerplate. The corpus statistic is exact and small. Blocks of documents report what is locally common, an upper bound
from those reports prunes the rest, a second pass counts what is left over all documents, a third one the families that hold it.

Equal texts become one class first. One text of each class is sampled ``BANDS * ROWS`` times; texts that agree on a band meet in a
bucket. In a bucket all members are compared with one leader by their exact weighted Jaccard similarity. Members that the leader
doesn't reach are compared further inside the task that holds the bucket (or a pair of its blocks), where the triangle inequality of
the Jaccard distance leaves a link possible: no pair is listed and no link is lost. Connected components of the links are the classes.

Defined cases: texts without a word (null, empty, marks only) link with their equal texts if they hold anything at all, and with
nothing if they are null or empty; texts of one to four words have one shingle, all their words; rows without an id stay alone;
repeated rows of an id are one document; an empty table gives no rows; other columns are untouched.
"""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, functions as F

from ringjoin.llm.components import connected_components
from ringjoin.llm.quality import PIECE, parts
from ringjoin.llm.scratch import Scratch
from ringjoin.llm.vector_dedup import _stars, _whole_buckets
from ringjoin.llm.worker import lean

WORDS = 5
SIMILAR = 0.8
BANDS = 20
ROWS = 4
COMMON = 0.01
LEAST_IDF = 0.05
MOSTLY = 0.5  # of a document's weight: what is made of common shingles
COUNT_BLOCK = 1024  # documents
BLOCK = 512  # members of a bucket that one task compares with as many others
SALTS = 32
SHINGLES = 1 << 16  # that are sampled at once
FEW_ROWS = 1000  # that go to a Python worker at once: texts, lists of shingles
FEW_IDS = 1 << 21  # in a hashed table some 100 MB
SEED = 5
_MUL = np.uint64(0x9E3779B97F4A7C15)
_STEP = 0x100000001B3  # odd: invertible modulo 2**64


def _mix(h: np.ndarray) -> np.ndarray:
    h = (h ^ (h >> np.uint64(31))) * np.uint64(0xBF58476D1CE4E5B9)
    h = (h ^ (h >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return h ^ (h >> np.uint64(32))


def _powers(base: int, n: int) -> np.ndarray:
    out = np.full(n, np.uint64(base % 2**64))
    out[:1] = 1
    return np.multiply.accumulate(out, out=out)


_WORD_BYTE = np.zeros(256, bool)
_WORD_BYTE[list(b"abcdefghijklmnopqrstuvwxyz0123456789ABCDEFGHIJKLMNOPQRSTUVWXYZ")] = True
_WORD_BYTE[128:] = True


def shingles(data: np.ndarray, starts: np.ndarray, ends: np.ndarray, words: int = WORDS) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Bytes of adjacent documents -> (document, shingle hash, count), by document and hash, each pair once."""
    inside = _WORD_BYTE[data]
    opens = inside.copy()
    opens[1:] &= ~inside[:-1]
    opens[starts[starts < len(data)]] = inside[starts[starts < len(data)]]
    first = np.flatnonzero(opens)
    closes = inside.copy()
    closes[:-1] &= ~inside[1:]
    at = ends[(ends > 0) & (ends > starts)] - 1
    closes[at] = inside[at]
    last = np.flatnonzero(closes) + 1
    total = np.zeros(len(data) + 1, np.uint64)
    np.cumsum(_powers(_STEP, len(data)) * (data.astype(np.uint64) + np.uint64(1)), out=total[1:])
    back = _powers(pow(_STEP, -1, 2**64), len(data))
    word = _mix((total[last] - total[first]) * back[first] + (last - first).astype(np.uint64))
    doc = np.searchsorted(starts, first, "right") - 1
    # an empty document shares its start with the next one, which searchsorted finds last
    per_doc = np.bincount(doc, minlength=len(starts))
    left = np.repeat(np.cumsum(per_doc), per_doc) - np.arange(len(word))  # words from here to the document's end
    hashes, owners = [], []
    for k in range(1, words + 1):
        here = np.flatnonzero(left >= words) if k == words else np.flatnonzero((per_doc[doc] == k) & (left == k))
        h = np.full(len(here), np.uint64(k))
        for j in range(k):
            h = (h * _MUL) + word[here + j]
        hashes.append(_mix(h))
        owners.append(doc[here])
    h, doc = np.concatenate(hashes), np.concatenate(owners)
    order = np.lexsort((h, doc))
    h, doc = h[order], doc[order]
    new = np.ones(len(h), bool)
    new[1:] = (h[1:] != h[:-1]) | (doc[1:] != doc[:-1])
    at = np.flatnonzero(new)
    return doc[at], h[at], np.diff(np.append(at, len(h)))


class Weights:
    """Weight of a shingle from its count in the document and the idf of the common ones."""

    def __init__(self, common: dict[int, int], families: int, share: float = COMMON, least: float = LEAST_IDF):
        self.hashes = np.array(sorted(common), np.uint64)
        whole = math.log((families + 1) / max(share * families, 1))
        self.idf = np.array([max(least, min(1.0, math.log((families + 1) / common[h]) / whole)) for h in sorted(common)])

    def __call__(self, h: np.ndarray, n: np.ndarray) -> np.ndarray:
        w = 1 + np.log(n)
        if len(self.hashes):
            at = np.minimum(np.searchsorted(self.hashes, h), len(self.hashes) - 1)
            w = np.where(self.hashes[at] == h, w * self.idf[at], w)
        return w


def _gamma_table() -> np.ndarray:
    """Quantiles of Gamma(2, 1) at 2**16 even levels, by Newton's method."""
    u = (np.arange(1 << 16) + 0.5) / (1 << 16)
    x = np.sqrt(2 * u) + u
    for _ in range(60):
        x = np.maximum(x - (1 - (1 + x) * np.exp(-x) - u) / np.maximum(x * np.exp(-x), 1e-300), x / 4)
    return x


GAMMA = _gamma_table().astype(np.float32)
LOG_GAMMA = np.log(GAMMA)


def bands_of(doc: np.ndarray, h: np.ndarray, w: np.ndarray, n_docs: int, bands: int = BANDS, rows: int = ROWS, seed: int = SEED) -> np.ndarray:
    """Band hashes (documents x bands) by improved consistent weighted sampling; 0 for documents without shingles. Documents are taken some
    at a time, so that what the rounds go through stays in the processor's cache."""
    out = np.zeros((n_docs, bands), np.uint64)
    if not len(h):
        return out
    begin = np.flatnonzero(np.concatenate([[True], doc[1:] != doc[:-1]]))
    end = np.append(begin[1:], len(doc))
    log_w = np.log(w).astype(np.float32)
    a = 0
    while a < len(begin):
        z = max(a + 1, int(np.searchsorted(end, begin[a] + SHINGLES, "right")))
        these = slice(begin[a], end[z - 1])
        _sample(out, doc[begin[a:z]], h[these], log_w[these], begin[a:z] - begin[a], end[a:z] - begin[a:z], bands * rows, rows, seed)
        a = z
    return out


def _sample(out: np.ndarray, who: np.ndarray, h: np.ndarray, log_w: np.ndarray, begin: np.ndarray, many: np.ndarray, rounds: int, rows: int, seed: int) -> None:
    m, turned = np.empty_like(h), np.empty_like(h)
    level = m.view("<u2").reshape(-1, 4)  # 16 bits each, the lowest first
    owner = np.repeat(np.arange(len(begin)), many)
    for k in range(rounds):
        np.add(h, np.uint64(((seed * 1000 + k) * 2 + 1) * int(_MUL) % 2**64), out=m)
        m *= np.uint64(0xBF58476D1CE4E5B9)
        m ^= np.right_shift(m, np.uint64(29), out=turned)
        m *= np.uint64(0x94D049BB133111EB)
        r, c, beta = GAMMA.take(level[:, 3]), LOG_GAMMA.take(level[:, 2]), level[:, 1] * np.float32(2**-16)
        t = np.floor(log_w / r + beta)
        cost = t - beta
        cost += 1
        cost *= r
        np.subtract(c, cost, out=cost)
        low = np.minimum.reduceat(cost, begin)
        hit = np.flatnonzero(cost == low.take(owner))
        hit = hit[np.concatenate([[True], owner[hit[1:]] != owner[hit[:-1]]])]
        sample = h[hit] + t[hit].astype(np.int64).astype(np.uint64) * _MUL
        out[who, k // rows] = _mix(out[who, k // rows] * _MUL + sample + np.uint64(k))


def _texts(docs: DataFrame, key: str, text: str) -> DataFrame:
    return docs.select(F.col(key).cast("long").alias("id"), F.lower(F.coalesce(F.col(text), F.lit(""))).alias("t"))


def families(doc: np.ndarray, h: np.ndarray, n: np.ndarray, common: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Shingles of documents (by document) -> which are in the sorted ``common``, and the family of every document that has shingles."""
    if not len(h):
        return np.zeros(0, bool), np.zeros(0, np.uint64)
    begin = np.flatnonzero(np.concatenate([[True], doc[1:] != doc[:-1]]))
    known = common[np.minimum(np.searchsorted(common, h), len(common) - 1)] == h if len(common) else np.zeros(len(h), bool)
    w, mixed = 1 + np.log(n), _mix(h * _MUL)
    mostly = np.add.reduceat(w * known, begin) >= MOSTLY * np.add.reduceat(w, begin)
    least = np.minimum.reduceat(np.where(known, mixed, np.uint64(2**64 - 1)), begin)
    return known, np.where(mostly, least, _mix(np.add.reduceat(mixed * n.astype(np.uint64), begin)))


def common_shingles(docs: DataFrame, scratch: Scratch, key: str, text: str, share: float = COMMON) -> tuple[dict[int, int], int]:
    """Exact family counts of the shingles in more than ``share`` of all documents, and the number of families."""

    def report(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, n = [], 0

        def flush():
            h, c = np.unique(np.concatenate(held), return_counts=True)
            much = c > n * share / 2
            return pa.RecordBatch.from_arrays([pa.array(h[much].view(np.int64)), pa.array(c[much]), pa.array(np.full(much.sum(), n))], ["h", "c", "n"])

        for b in batches:
            for p in parts(b.column(0), PIECE):
                _, h, _ = shingles(*p)
                held.append(h)
                n += len(p[1])
                if n >= COUNT_BLOCK:
                    yield flush()
                    held, n = [], 0
        if held:
            yield flush()

    rows = _texts(docs, key, text).select("t")
    seen = rows.mapInArrow(lean(report, "near"), "h long, c long, n long").groupBy("h").agg(F.sum("c").alias("c"), F.sum("n").alias("n"))
    seen = scratch.keep(seen, "reported")
    n = docs.count()
    # What a block doesn't report is at most half the share there: on average 2 / share times the shingles of a document can pass.
    likely = [r.h for r in seen.where(F.col("c") + (F.lit(n) - F.col("n")) * share / 2 > n * share).select("h").collect()]
    scratch.drop("reported")
    wanted = np.sort(np.array(likely, np.int64).view(np.uint64))

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = np.zeros(len(wanted), np.int64)
        for b in batches:
            for p in parts(b.column(0), PIECE):
                _, h, _ = shingles(*p)
                at = np.minimum(np.searchsorted(wanted, h), len(wanted) - 1)
                np.add.at(total, at[wanted[at] == h], 1)
        yield pa.RecordBatch.from_arrays([pa.array(wanted.view(np.int64)), pa.array(total)], ["h", "c"])

    with scratch.few_rows():
        exact = rows.mapInArrow(lean(count, "near"), "h long, c long").groupBy("h").agg(F.sum("c").alias("c")).where(F.col("c") > n * share).select("h").collect() if likely else []
    if not exact:
        return {}, n
    common = np.sort(np.array([r.h for r in exact], np.int64).view(np.uint64))

    def of_families(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for p in parts(b.column(0), PIECE):
                doc, h, n = shingles(*p)
                known, family = families(doc, h, n, common)
                of = np.cumsum(np.concatenate([[False], doc[1:] != doc[:-1]]))[known] if len(h) else np.zeros(0, int)
                pairs = np.concatenate([np.stack([h[known], family[of]], 1), np.stack([np.zeros_like(family), family], 1)])
                pairs = np.unique(pairs, axis=0).view(np.int64)
                yield pa.RecordBatch.from_arrays([pa.array(pairs[:, 0]), pa.array(pairs[:, 1])], ["h", "family"])

    with scratch.few_rows():
        held = rows.mapInArrow(lean(of_families, "near"), "h long, family long").distinct().groupBy("h").agg(F.count("*").alias("c")).collect()
    found = {int(np.int64(r.h).view(np.uint64)): r.c for r in held}
    return {h: c for h, c in found.items() if h}, found.get(0, 0)


def sketch(docs: DataFrame, weights: Weights, key: str, text: str) -> DataFrame:
    """``(id, k1, k2, bands)``: two hashes that stand for the text, and its bands (none for texts without a word)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            at = 0
            for p in parts(b.column(3), PIECE):
                doc, h, n = shingles(*p)
                out = [x if x.any() else x[:0] for x in bands_of(doc, h, weights(h, n), len(p[1])).view(np.int64)]
                own = b.slice(at, len(out))
                yield pa.RecordBatch.from_arrays([own.column(0), own.column(1), own.column(2), pa.array(out, pa.list_(pa.int64()))], ["id", "k1", "k2", "bands"])
                at += len(out)

    whole = F.col(text)
    rows = docs.select(F.col(key).cast("long").alias("id"), F.xxhash64(F.lit(1), whole).alias("k1"), F.xxhash64(F.lit(2), whole).alias("k2"), F.lower(whole).alias("t"))
    return rows.where((F.length(whole) > 0) & F.col("id").isNotNull()).mapInArrow(lean(run, "near"), "id long, k1 long, k2 long, bands array<long>")


def shingle_lists(docs: DataFrame, weights: Weights) -> DataFrame:
    """``(id, t)`` -> ``(id, h array<int>, w array<float>)``: sorted shingles; no weights where all are 1."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            at = 0
            for p in parts(b.column(1), PIECE):
                hs, ws = [], []
                doc, h, n = shingles(*p)
                w = weights(h, n).astype(np.float32)
                cuts = np.searchsorted(doc, np.arange(1, len(p[1])))
                for a, x in zip(np.split((h >> np.uint64(32)).astype(np.uint32).view(np.int32), cuts), np.split(w, cuts), strict=True):
                    hs.append(a)
                    ws.append(x if (x != 1).any() else x[:0])
                yield pa.RecordBatch.from_arrays([b.column(0).slice(at, len(hs)), pa.array(hs, pa.list_(pa.int32())), pa.array(ws, pa.list_(pa.float32()))], ["id", "h", "w"])
                at += len(hs)

    return docs.mapInArrow(lean(run, "near"), "id long, h array<int>, w array<float>")


def weighted_jaccard(ha: np.ndarray, wa: np.ndarray, hb: np.ndarray, wb: np.ndarray) -> float:
    wa, wb = (wa if len(wa) else np.ones(len(ha))), (wb if len(wb) else np.ones(len(hb)))
    _, i, j = np.intersect1d(ha, hb, return_indices=True)
    shared = np.minimum(wa[i], wb[j]).sum(dtype=float)
    whole = wa.sum(dtype=float) + wb.sum(dtype=float) - shared
    return float(shared / whole) if whole else 0.0


def compare(pairs: DataFrame, lists: DataFrame) -> DataFrame:
    """``(a, b)`` -> ``(a, b, s)`` with the exact weighted Jaccard similarity."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            cols = [[x.values.to_numpy() for x in b.column(c)] for c in (2, 3, 4, 5)]
            s = [weighted_jaccard(*x) for x in zip(*cols, strict=True)]
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), pa.array(s, pa.float64())], ["a", "b", "s"])

    both = pairs.join(lists.select(F.col("id").alias("b"), F.col("h").alias("hb"), F.col("w").alias("wb")), "b")
    both = both.join(lists.select(F.col("id").alias("a"), F.col("h").alias("ha"), F.col("w").alias("wa")), "a")
    return both.select("a", "b", "ha", "wa", "hb", "wb").mapInArrow(lean(run, "near"), "a long, b long, s double")


def similar_in_buckets(dealt: DataFrame, similar: float) -> DataFrame:
    """Rows ``(key, band, id, led, block, cross, h, w, bands)`` sorted by key -> links ``(u, v)`` that connect what is similar.

    Pairs of two led members are settled; a pair that met in an earlier band was judged there; blocks of a split bucket meet in pairs."""

    def judge(t: pa.Table) -> pa.RecordBatch | None:
        get = lambda c: t.column(c).combine_chunks()
        ids, led, block, band = get("id").to_numpy(), get("led").to_numpy(zero_copy_only=False), get("block").to_numpy(), int(get("band")[0].as_py())
        cross = get("cross")[0].as_py()
        lists, weights = get("h"), get("w")
        size = lists.value_lengths().to_numpy()
        h = lists.flatten().to_numpy()
        begin = np.cumsum(size) - size
        w = np.ones(len(h), np.float32)
        many = weights.value_lengths().to_numpy()
        w[np.repeat(many > 0, size)] = weights.flatten().to_numpy()
        _, at = np.unique(h, return_inverse=True)
        total = np.add.reduceat(w, begin)
        bands = get("bands").flatten().to_numpy().reshape(len(ids), -1)[:, :band]
        mine, us, vs = np.zeros(at.max() + 1, np.float32), [], []
        for i in np.flatnonzero(~led):
            part = slice(begin[i], begin[i] + size[i])
            mine[at[part]] = w[part]
            shared = np.add.reduceat(np.minimum(mine[at], w), begin)
            mine[at[part]] = 0
            ok = shared >= (similar - 1e-6) * (total + total[i] - shared)
            ok[i] = False
            if cross:
                ok &= block != block[i]
            if band:
                ok &= ~(bands == bands[i]).any(axis=1)
            j = np.flatnonzero(ok)
            if len(j):
                us.append(np.full(len(j), ids[i]))
                vs.append(ids[j])
        if not us:
            return None
        u, v = np.concatenate(us), np.concatenate(vs)
        seen = np.unique(np.concatenate([u, v]))
        part = seen[_stars(np.searchsorted(seen, u), np.searchsorted(seen, v), len(seen))]
        return pa.RecordBatch.from_arrays([pa.array(seen), pa.array(part)], ["u", "v"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for t in _whole_buckets(batches):
            key = t.column("key").combine_chunks().to_numpy()
            cuts = np.flatnonzero(np.concatenate([[True], key[1:] != key[:-1], [True]]))
            for a, z in zip(cuts[:-1], cuts[1:], strict=True):
                if z - a > 1 and (out := judge(t.slice(a, z - a))) is not None:
                    yield out

    return dealt.mapInArrow(lean(run, "near"), "u long, v long")


def near_links(members: DataFrame, lists: DataFrame, scratch: Scratch, similar: float = SIMILAR, block: int = BLOCK) -> DataFrame:
    """``members(bucket, band, id)`` of buckets with two texts or more, ``lists(id, h, w, bands)`` -> links ``(u, v)`` that connect what is
    similar.

    First every member meets its bucket's leader, the one that meets most others in all buckets. A bucket is done if that reaches all.
    Else those it doesn't reach (unled) are compared with each other and with all that are far enough from the leader to be linked to
    one of them: a led member x closer than (nearest unled distance) - (1 - similar) cannot be."""
    far = 1 - similar
    sizes = members.groupBy("bucket").agg(F.count("*").alias("n"))
    hub = members.join(sizes, "bucket").groupBy("id").agg(F.sum("n").alias("hub"))
    led_by = scratch.keep(members.join(hub, "id").groupBy("bucket").agg(F.max(F.struct(F.col("hub"), -F.col("id"))).alias("top")).select("bucket", (-F.col("top.col2")).alias("leader")), "leaders")
    met = members.join(led_by, "bucket").where(F.col("id") != F.col("leader")).select("bucket", "band", "id", F.least("id", "leader").alias("a"), F.greatest("id", "leader").alias("b"))
    met = scratch.keep(met, "met")
    known = scratch.keep(compare(met.select("a", "b").distinct(), lists), "compared")
    judged = met.join(known, ["a", "b"]).select("bucket", "band", "id", (1 - F.col("s")).alias("d"))
    judged = judged.withColumn("led", F.col("d") <= far)
    nearest = judged.groupBy("bucket").agg(F.min(F.when(~F.col("led"), F.col("d"))).alias("nearest"), F.count("*").alias("n")).where("nearest is not null and n > 1")
    rest = judged.join(nearest, "bucket").where(~F.col("led") | (F.col("d") >= F.col("nearest") - far - 1e-6)).select("bucket", "band", "id", "led")
    rest = scratch.keep(rest, "rest")
    # A bucket of several blocks is not one key: its rows are dealt over ``SALTS`` copies of its number of blocks.
    blocks = rest.groupBy("bucket").agg(F.ceil(F.count("*") / block).cast("int").alias("blocks")).where("blocks > 1").withColumn("salt", F.explode(F.sequence(F.lit(0), F.lit(SALTS - 1))))
    put = rest.withColumn("salt", F.pmod(F.xxhash64("id", F.lit(4)), F.lit(SALTS)).cast("int")).join(blocks, ["bucket", "salt"], "left").drop("salt").withColumn("blocks", F.coalesce("blocks", F.lit(1)))
    put = put.withColumn("block", F.pmod(F.xxhash64("id", F.lit(3)), F.col("blocks")).cast("int"))
    put = put.withColumn("with", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1))).withColumn("cross", F.col("with") != F.col("block"))
    key = F.when(F.col("blocks") == 1, F.col("bucket")).otherwise(F.xxhash64("bucket", F.least("with", "block"), F.greatest("with", "block")))
    put = put.select(key.alias("key"), "band", "id", "led", "block", "cross").join(lists, "id")
    found = similar_in_buckets(put.repartition("key").sortWithinPartitions("key"), similar)
    return known.where(F.col("s") >= similar).select(F.col("a").alias("u"), F.col("b").alias("v")).union(scratch.keep(found, "links"))


def by_ids(rows: DataFrame, key: str, ids: DataFrame, how: str) -> DataFrame:
    """Rows whose ``key`` is (``left_semi``) or is not (``left_anti``) in ``ids(_id)``. Up to ``FEW_IDS`` ids are broadcast, whatever the session's
    threshold: else all texts move to be told which few of them are meant. Beyond that both sides are dealt by id."""
    few = ids.count() <= FEW_IDS
    return rows.join(F.broadcast(ids) if few else ids, F.col(key) == F.col("_id"), how)


def near_classes(docs: DataFrame, scratch: Scratch, key: str = "doc_id", text: str = "text", similar: float = SIMILAR) -> DataFrame:
    """``(key, class_id, kept)`` of every row: the smallest id of its class, and whether that is its own."""
    weights = Weights(*common_shingles(docs, scratch, key, text))
    sketched = scratch.keep(sketch(docs, weights, key, text), "sketches")
    equal = scratch.keep(sketched.groupBy("k1", "k2").agg(F.min("id").alias("rep"), F.first("bands").alias("bands")), "equal")
    put = equal.select(F.col("rep").alias("id"), F.posexplode("bands").alias("band", "h")).select(F.xxhash64("band", "h").alias("bucket"), "band", "id")
    full = put.groupBy("bucket").agg(F.min("id").alias("lo"), F.max("id").alias("hi")).where("lo < hi").select("bucket")
    members = scratch.keep(put.join(full, "bucket"), "members")
    texts = by_ids(_texts(docs, key, text), "id", members.select(F.col("id").alias("_id")).distinct(), "left_semi")
    lists = shingle_lists(texts, weights).dropDuplicates(["id"]).join(equal.select(F.col("rep").alias("id"), "bands"), "id")
    lists = scratch.keep(lists, "lists")
    parts_of = connected_components(near_links(members, lists, scratch, similar), scratch)
    classes = equal.drop("bands").join(parts_of, F.col("rep") == F.col("node"), "left").select("k1", "k2", F.coalesce("component", "rep").alias("class_id"))
    classes = scratch.keep(classes, "classes")
    found = scratch.keep(sketched.select("id", "k1", "k2").join(classes, ["k1", "k2"]).select("id", "class_id"), "found")
    scratch.drop("sketches", "equal", "members", "lists", "leaders", "met", "compared", "rest", "links", "classes", "cc*")
    out = docs.select(F.col(key)).join(found.groupBy("id").agg(F.min("class_id").alias("class_id")), F.col(key) == F.col("id"), "left")
    return out.select(key, F.coalesce("class_id", F.col(key).cast("long")).alias("class_id")).withColumn("kept", F.col("class_id").eqNullSafe(F.col(key)))


def deduplicated(docs: DataFrame, scratch: Scratch, key: str = "doc_id", text: str = "text", similar: float = SIMILAR) -> DataFrame:
    """``docs`` with one document of each class; of rows with the same id one stays."""
    classes = scratch.keep(near_classes(docs, scratch, key, text, similar), "judged")
    left = by_ids(docs, key, classes.where(~F.col("kept")).select(F.col(key).alias("_id")).distinct(), "left_anti")
    if classes.where(F.col(key).isNotNull()).groupBy(key).count().where("count > 1").isEmpty():
        return left
    # Ids that occur again: the rows that hold them, and no others, are compared; texts of all others stay where they are.
    again = scratch.keep(classes.where(F.col(key).isNotNull()).groupBy(key).count().where("count > 1").select(F.col(key).alias("_id")), "again")
    left = scratch.keep(left, "left")
    return by_ids(left, key, again, "left_anti").unionByName(by_ids(left, key, again, "left_semi").dropDuplicates([key]))


def op2_near_dedup(spark, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text")
    return near_classes(docs, Scratch(spark, "near", FEW_ROWS))
