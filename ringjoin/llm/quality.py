"""Operator 4: document quality from a linear-chain conditional random field over lines.

Every line is labelled good or bad. A line's features are its own shares of letters, marks, symbols and repeats and those of the
lines before and after it; the chain learns how labels follow each other. A document's score is the mean of its lines' marginal
probabilities of being good (forward-backward), weighted by their lengths in bytes.

Fitting: a seeded sample of at most ``SAMPLE`` labelled documents of either label; their lines take the document's label. Workers
turn the sampled texts into features, only those reach the driver. Every text is scored whole, by array operations over the bytes
of many documents at once, cut into parts of ``PIECE`` bytes (a longer document is a part of its own).

Defined cases: null, empty and blank texts score 0; repeated rows score alike; an empty table gives no rows; with labelled
documents of one kind only (or none) there is nothing to tell apart and every text that holds anything scores 1.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import pyarrow.compute
from pyspark.sql import Column, DataFrame, functions as F

from ringjoin.llm.worker import give_back, kept, lean

SAMPLE = 2000
KEEP = 0.7
PART = 1 << 20
PIECE = 1 << 18  # bytes of text where many arrays as long are needed at once
STEPS = 120
RATE = 0.15
RIDGE = 1e-4
SEED = 11
CLASSES = ("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "0123456789", ".,;:'\"-?()", "#$%&*@^~=+<>\\/_`[]{}", "!", "|")
OWN = len(CLASSES) + 6
WIDTH = 3 * OWN + 2


def _counts(mask: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
    total = np.zeros(len(mask) + 1, np.int64)
    np.cumsum(mask, out=total[1:])
    return total[ends] - total[starts]


def line_features(data: np.ndarray, doc_starts: np.ndarray, doc_ends: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Bytes of adjacent documents -> features of each line, its length in bytes, and the number of lines of each document."""
    breaks = np.flatnonzero(data == 10)
    lines = np.searchsorted(breaks, doc_ends) - np.searchsorted(breaks, doc_starts) + 1
    starts, ends = np.sort(np.concatenate([doc_starts, breaks + 1]), kind="stable"), np.sort(np.concatenate([doc_ends, breaks]), kind="stable")
    size = ends - starts
    share = lambda n: n / np.maximum(size, 1)
    x = np.zeros((len(size), OWN))
    x[:, 0] = np.log1p(size)
    for k, chars in enumerate(CLASSES):
        table = np.zeros(256, np.uint8)
        table[list(chars.encode())] = 1
        x[:, 1 + k] = share(_counts(table[data], starts, ends))
    space = (data == 32) | (data == 9) | (data == 10) | (data == 13)
    before = np.concatenate([[True], space[:-1]])
    first = ~space & before
    first[doc_starts[doc_starts < len(data)]] |= ~space[doc_starts[doc_starts < len(data)]]
    words = np.flatnonzero(first)
    in_line = np.searchsorted(starts, words, "right") - 1
    k = len(CLASSES) + 1
    x[:, k] = share(np.bincount(in_line, minlength=len(size)))
    if len(words) > 1:
        mass = np.zeros(len(data) + 1, np.int64)
        np.cumsum(np.where(space, 0, data.astype(np.int64) * data), out=mass[1:])
        weight = mass[np.concatenate([words[1:], [len(data)]])] - mass[words]
        same = (weight[1:] == weight[:-1]) & (in_line[1:] == in_line[:-1])
        x[:, k + 1] = np.bincount(in_line[1:][same], minlength=len(size)) / np.maximum(np.bincount(in_line, minlength=len(size)), 1)
        total = mass[ends] - mass[starts]
    else:
        total = np.zeros(len(size), np.int64)
    at = lambda p: data[np.clip(p, 0, max(len(data) - 1, 0))] if len(data) else np.zeros(len(p), np.uint8)
    opening = at(starts)
    x[:, k + 2] = (size > 0) & (opening >= 65) & (opening <= 90)
    x[:, k + 3] = size == 0
    doc = np.repeat(np.arange(len(lines)), lines)
    order = np.lexsort((total, size, doc))
    twin = (doc[order][1:] == doc[order][:-1]) & (size[order][1:] == size[order][:-1]) & (total[order][1:] == total[order][:-1]) & (size[order][1:] > 0)
    x[order[1:][twin], k + 4] = 1
    x[order[:-1][twin], k + 4] = 1
    out = np.zeros((len(size), WIDTH), np.float32)
    out[:, :OWN] = x
    same_doc = np.concatenate([[False], doc[1:] == doc[:-1]])
    out[1:, OWN : 2 * OWN] = x[:-1] * same_doc[1:, None]
    out[:-1, 2 * OWN : 3 * OWN] = x[1:] * same_doc[1:, None]
    out[:, 3 * OWN] = ~same_doc
    out[:, 3 * OWN + 1] = np.concatenate([~same_doc[1:], [True]]) if len(doc) else 0
    return out, size, lines


def _marginals(gap: np.ndarray, lines: np.ndarray, jump: np.ndarray) -> tuple[np.ndarray, np.ndarray, float]:
    """``gap``: score of good less that of bad for each line, documents one after another; ``jump[a, b]``: of label b after a.

    Gives P(good) of each line, the expected counts of the four jumps, and the sum of the log partition sums."""
    order = np.argsort(-lines, kind="stable")
    begin = (np.cumsum(lines) - lines)[order]
    many = lines[order]
    n, most = len(gap), int(many[0]) if len(many) else 0
    live = np.searchsorted(-many, -np.arange(most), "left")
    emit = np.zeros((n, 2))
    emit[:, 1] = gap
    ahead, back = np.zeros((n, 2)), np.zeros((n, 2))
    for t in range(most):
        at = begin[: live[t]] + t
        if t:
            prev = ahead[at - 1]
            ahead[at] = emit[at] + np.logaddexp(prev[:, :1] + jump[0], prev[:, 1:] + jump[1])
        else:
            ahead[at] = emit[at]
    for t in range(most - 2, -1, -1):
        at = begin[: live[t + 1]] + t
        nxt = back[at + 1] + emit[at + 1]
        back[at] = np.logaddexp(nxt[:, :1] + jump[:, 0], nxt[:, 1:] + jump[:, 1])
    both = ahead + back
    whole = np.logaddexp(both[:, 0], both[:, 1])
    ends = begin + many - 1
    inner = np.ones(n, bool)
    inner[begin] = False
    i = np.flatnonzero(inner)
    pair = ahead[i - 1][:, :, None] + jump[None] + (emit[i] + back[i])[:, None, :] - whole[i][:, None, None]
    return 1 / (1 + np.exp(np.clip(both[:, 0] - both[:, 1], -700, 700))), np.exp(pair).sum(axis=0), float(whole[ends].sum())


@dataclass
class LineField:
    """Weights of the field; ``score`` takes an Arrow array of texts."""

    weights: np.ndarray
    jump: np.ndarray
    mean: np.ndarray
    spread: np.ndarray

    @staticmethod
    def fit(x: np.ndarray, lines: np.ndarray, good: np.ndarray) -> LineField:
        mean, spread = x.mean(axis=0), x.std(axis=0) + 1e-6
        z = np.concatenate([(x - mean) / spread, np.ones((len(x), 1))], axis=1)
        y = np.repeat(good, lines).astype(float)
        inner = np.ones(len(x), bool)
        inner[np.cumsum(lines) - lines] = False
        i = np.flatnonzero(inner)
        seen = np.array([[np.sum((y[i - 1] == a) & (y[i] == b)) for b in (0, 1)] for a in (0, 1)], float)
        theta = np.zeros(z.shape[1] + 4)
        m, v = np.zeros_like(theta), np.zeros_like(theta)
        for step in range(1, STEPS + 1):
            p, jumps, _ = _marginals(z @ theta[:-4], lines, theta[-4:].reshape(2, 2))
            g = np.concatenate([z.T @ (p - y), (jumps - seen).ravel()]) / len(x) + RIDGE * theta
            m, v = 0.9 * m + 0.1 * g, 0.99 * v + 0.01 * g * g
            theta = theta - RATE * (m / (1 - 0.9**step)) / (np.sqrt(v / (1 - 0.99**step)) + 1e-8)
        return LineField(theta[:-4], theta[-4:].reshape(2, 2), mean, spread)

    def score(self, texts: pa.Array) -> np.ndarray:
        out = [self._part(*p) for p in parts(texts, PIECE)]
        return np.concatenate(out) if out else np.zeros(0)

    def _part(self, data: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
        x, size, lines = line_features(data, starts, ends)
        gap = ((x - self.mean) / self.spread) @ self.weights[:-1] + self.weights[-1]
        p, _, _ = _marginals(gap, lines, self.jump)
        first = np.cumsum(lines) - lines
        weight = np.add.reduceat(size, first)
        held = np.add.reduceat((x[:, len(CLASSES) + 1] > 0).astype(int), first)  # lines that hold a word
        return np.where(held > 0, np.add.reduceat(p * size, first) / np.maximum(weight, 1), 0.0)


@dataclass
class Indifferent:
    """Stands for the field where there is nothing to tell apart."""

    def score(self, texts: pa.Array) -> np.ndarray:
        return np.array([float(bool(t and t.strip())) for t in texts.to_pylist()])


def parts(texts: pa.Array, size: int = PART):
    """Bytes, starts and ends of documents, about ``size`` bytes at a time; a null is an empty text. Only one part is held at once."""
    cuts = np.concatenate([[0], np.cumsum(pa.compute.fill_null(pa.compute.binary_length(texts), 0).to_numpy(zero_copy_only=False).astype(np.int64))])
    at = 0
    while at < len(texts):
        to = max(at + 1, int(np.searchsorted(cuts, cuts[at] + size, "right")) - 1)
        some = texts.slice(at, to - at)
        if some.null_count:
            some = some.fill_null("")
        some = some.cast(pa.large_string())
        buffers = some.buffers()
        begin = np.frombuffer(buffers[1], np.int64)[some.offset]
        data = np.frombuffer(buffers[2], np.uint8) if buffers[2] else np.zeros(0, np.uint8)
        yield data[begin : begin + cuts[to] - cuts[at]], cuts[at:to] - cuts[at], cuts[at + 1 : to + 1] - cuts[at]
        at = to


def held_out(key: str) -> Column:
    return F.coalesce(F.pmod(F.crc32(F.col(key).cast("string")), F.lit(4)) == 2, F.lit(False))


def fit(docs: DataFrame, labels: DataFrame, key: str = "doc_id", text: str = "text", sample: int = SAMPLE) -> LineField | Indifferent:
    """``labels(key, quality)``: rows whose id is held out are never looked at; documents with contrary labels neither."""
    known = labels.where(F.col("quality").isin(0, 1) & F.col(key).isNotNull() & ~held_out(key)).groupBy(key).agg(F.min("quality").alias("lo"), F.max("quality").alias("hi")).where("lo = hi")
    ids = [known.where(F.col("lo") == kind).orderBy(F.xxhash64(F.lit(SEED), key), key).limit(sample) for kind in (0, 1)]
    chosen = ids[0].union(ids[1]).select(F.col(key).alias("_id"), F.col("lo").alias("quality"))

    def run(batches):
        for b in batches:
            keys, good, x, lines = b.column(0), b.column(2), [], []
            for p in parts(b.column(1), PIECE):
                f, _, n = line_features(*p)
                cut = np.cumsum(n)[:-1]
                x += [a.tobytes() for a in np.split(f, cut)]
                lines += n.tolist()
            yield pa.RecordBatch.from_arrays([keys, good, pa.array(lines, pa.int32()), pa.array(x, pa.binary())], ["k", "good", "lines", "x"])

    rows = docs.select(F.col(key).alias("k"), F.col(text).alias("t")).join(F.broadcast(chosen), F.col("k") == F.col("_id")).select("k", "t", F.col("quality").cast("int").alias("good"))
    kind = docs.schema[key].dataType.simpleString()
    # One document of an id: at most 2 * SAMPLE rows reach the driver.
    found = rows.mapInArrow(lean(run, "quality"), f"k {kind}, good int, lines int, x binary").dropDuplicates(["k"]).collect()
    found.sort(key=lambda r: r.k)
    good = np.array([r.good for r in found])
    if len(set(good.tolist())) < 2:
        return Indifferent()
    x = np.concatenate([np.frombuffer(r.x, np.float32) for r in found]).reshape(-1, WIDTH)
    return LineField.fit(x, np.array([r.lines for r in found]), good)


def scorer(field: LineField | Indifferent):
    """Arrow function of a text column."""

    @F.arrow_udf("double")
    def quality(texts: pa.Array) -> pa.Array:
        kept("quality")
        try:
            return pa.array(np.clip(field.score(texts), 0.0, 1.0), pa.float64())
        finally:
            give_back()

    return quality


def score_quality(docs: DataFrame, field: LineField | Indifferent, key: str = "doc_id", text: str = "text", keep: float = KEEP) -> DataFrame:
    out = docs.select(key, held_out(key).alias("held_out"), scorer(field)(F.col(text)).alias("score"))
    return out.withColumn("predicted", (F.col("score") >= keep).cast("int"))


def op4_quality(spark, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text")
    return score_quality(docs, fit(docs, spark.read.parquet(f"{sf_dir}/labels.parquet")))
