"""Operator 7: URL verdicts by rules and, where none fits, by the ratio of two character language models.

One variable-order Markov model is fitted to accepted URLs and one to rejected ones: contexts of up to ``ORDER`` characters are
kept where they were seen often enough, and every probability is smoothed into the next shorter context (Witten-Bell). The score is
the difference of log likelihoods per character; its threshold is calibrated on labelled URLs held back from fitting, at a given
share of accepted URLs that may be lost. All labelled URLs take part: their contexts are counted by Spark, three quarters for the models, and all
of the last quarter are scored for the threshold. Only contexts seen often enough, their counts and the threshold reach the driver.

Labels are a parameter. The query has none given: a URL that holds a seed word is a rejected example, the others are the accepted
background, but for those that a rule blocks. (The rules' own verdicts are no fair examples: they name whole domains, and a model of them
blocks every domain that no rule names.)

Defined cases: a null URL or one without ``://`` has an empty host and path and fits no rule, it is scored as it stands (null as
empty) and an empty one is allowed; repeated rows get the same verdict; without rejected (or accepted) examples all is allowed.
"""

from __future__ import annotations

import math
from collections import Counter, defaultdict
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import Column, DataFrame, functions as F

from ringjoin.llm.scratch import Scratch

ORDER = 5
SEEN = 2  # times a context must have been seen
COUNTED = 1_000_000  # counters that a task holds before it passes them on
LOSS = 0.005  # share of accepted URLs that the threshold may reject
REMEMBERED = 500_000
START = "\x02"
# The rules of the contract, and seed words of rejected examples.
RULES = (("allow", "org/"), ("block", "example.org/es/"), ("block", "example.org/en/1"), ("allow", "com/fr/"), ("block", "com/de/"))
SEED_WORDS = ("spam", "casino", "gambl", "poker", "bets", "porn", "xxx", "adult", "escort", "pills", "viagra", "ads-track", "adserv", "phish", "malware", "warez")


def host_path(url: Column) -> tuple[Column, Column]:
    rest = F.when(F.instr(url, "://") > 0, F.substring(url, F.instr(url, "://") + 3, F.length(url)))
    host = F.regexp_extract(rest, "^[^/?#]*", 0)
    path = F.regexp_extract(F.substring(rest, F.length(host) + 1, F.length(rest)), "^[^?#]*", 0)
    lower = F.translate(host, "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")
    return F.coalesce(lower, F.lit("")), F.coalesce(path, F.lit(""))


def rule_for(host: Column, path: Column, rules=RULES) -> tuple[Column, Column]:
    """The longest fitting rule and what it says, both null where none fits."""
    rule = says = F.lit(None).cast("string")
    for what, text in sorted(rules, key=lambda r: len(r[1])):
        at, _, start = text.partition("/")
        fits = ((host == at) | F.endswith(host, F.lit(f".{at}"))) & F.startswith(path, F.lit(f"/{start}"))
        rule, says = F.when(fits, text).otherwise(rule), F.when(fits, what).otherwise(says)
    return rule, says


def grams(url: str) -> Iterator[tuple[str, str]]:
    """Every character of a URL with each of its contexts."""
    u = START * ORDER + url
    for i in range(ORDER, len(u)):
        for k in range(ORDER + 1):
            yield u[i - k : i], u[i]


class UrlModel:
    """Character counts by context, as variable-order probabilities."""

    def __init__(self, urls: list[str] = (), counted: Iterator[tuple[str, str, int]] | None = None):
        seen: dict[str, Counter] = defaultdict(Counter)
        for context, char, n in counted if counted is not None else ((*g, 1) for u in urls for g in grams(u)):
            seen[context][char] += n
        self.next = {c: (n, sum(n.values())) for c, n in seen.items() if not c or sum(n.values()) >= SEEN}

    def probability(self, context: str, char: str) -> float:
        p = 1 / 1024  # of a character not seen at all
        for k in range(len(context) + 1):
            found = self.next.get(context[len(context) - k :])
            if found is None:
                break
            n, total = found
            p = (n.get(char, 0) + len(n) * p) / (total + len(n))
        return p


class UrlRatio:
    def __init__(self, accepted: list[str], rejected: list[str], loss: float = LOSS):
        held = lambda urls, k: [u for i, u in enumerate(urls) if (i % 4 == 3) == k]
        self.yes, self.no, self.known, self.threshold = UrlModel(held(accepted, False)), UrlModel(held(rejected, False)), {}, -math.inf
        self.held_back: dict[str, int] = {}  # labelled URLs that only the threshold saw, and how many of them it misjudges
        if accepted and rejected:
            good, bad = sorted(map(self.score, held(accepted, True) or accepted)), sorted(map(self.score, held(rejected, True) or rejected))
            keeps = good[int(loss * len(good))]  # rejects at most that share
            gap = [x for x in bad if x < keeps]
            self.threshold = (keeps + gap[-1]) / 2 if gap else keeps
            lost, missed = sum(x < self.threshold for x in good), sum(x >= self.threshold for x in bad)
            self.held_back = {"accepted": len(good), "false_blocks": lost, "rejected": len(bad), "misses": missed}
            self.known.clear()  # the model is sent to the workers without what it remembers

    def score(self, url: str) -> float:
        """Log-likelihood difference per character, above 0 where the accepted model fits better."""
        if not url:
            return 0.0
        text, total, known = START * ORDER + url, 0.0, self.known
        for i in range(len(url)):
            gram = text[i : i + ORDER + 1]
            d = known.get(gram)
            if d is None:
                if len(known) >= REMEMBERED:
                    known.clear()
                d = known[gram] = math.log(self.yes.probability(gram[:-1], gram[-1]) / self.no.probability(gram[:-1], gram[-1]))
            total += d
        return total / len(url)

    def rejects(self, url: str) -> bool:
        return bool(url) and self.score(url) < self.threshold


def counts(urls: DataFrame) -> DataFrame:
    """``(url, accepted)`` -> ``(accepted, context, next array<struct<char, n>>)`` of the contexts seen often enough, over all rows."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        seen: Counter = Counter()

        def flush() -> pa.RecordBatch:
            kinds, contexts, chars = zip(*seen, strict=True)
            return pa.RecordBatch.from_arrays([pa.array(kinds), pa.array(contexts), pa.array(chars), pa.array(seen.values(), pa.int64())], ["accepted", "context", "char", "n"])

        for b in batches:
            for u, kind in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), strict=True):
                seen.update((kind, *g) for g in grams(u))
                if len(seen) >= COUNTED:
                    yield flush()
                    seen.clear()
        if seen:
            yield flush()

    each = urls.select("url", "accepted").mapInArrow(run, "accepted boolean, context string, char string, n long").groupBy("accepted", "context", "char").agg(F.sum("n").alias("n"))
    whole = each.groupBy("accepted", "context").agg(F.sum("n").alias("total"), F.collect_list(F.struct("char", "n")).alias("next"))
    return whole.where((F.col("total") >= SEEN) | (F.col("context") == "")).select("accepted", "context", "next")


def scored(urls: DataFrame, model: UrlRatio) -> DataFrame:
    """``(url, accepted)`` -> ``(accepted, score)``."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            yield pa.RecordBatch.from_arrays([b.column(1), pa.array([model.score(u) for u in b.column(0).to_pylist()], pa.float64())], ["accepted", "score"])

    return urls.select("url", "accepted").mapInArrow(run, "accepted boolean, score double")


def every_fourth(urls: DataFrame, scratch: Scratch) -> DataFrame:
    """``(url, accepted, held)``: ranks within either kind, read backwards. Ranges are sorted side by side, a count for each range gives the offsets."""
    by = ("accepted", "back")
    rows = urls.withColumn("back", F.reverse("url")).repartitionByRange(*by).sortWithinPartitions(*by).select("url", "accepted", F.monotonically_increasing_id().alias("at"))
    rows = scratch.keep(rows, "sorted").withColumn("part", F.shiftright("at", 33))
    sizes, before, first = sorted((r.part, r.accepted, r["count"]) for r in rows.groupBy("part", "accepted").count().collect()), 0, {}
    for part, _, n in sizes:
        first.setdefault(part, before)
        before += n
    rejected = sum(n for _, kind, n in sizes if not kind)
    offsets = urls.sparkSession.createDataFrame(list(first.items()), "part long, before long")
    rank = F.col("before") + F.col("at").bitwiseAND((1 << 33) - 1) - F.when(F.col("accepted"), rejected).otherwise(0)
    return rows.join(F.broadcast(offsets), "part").select("url", "accepted", (rank % 4 == 3).alias("held"))


def fit(labelled: DataFrame, loss: float = LOSS) -> UrlRatio:
    """``labelled(url, accepted boolean)``: models of all different URLs, but for every fourth of either kind in the order of their endings, which set
    the threshold."""
    scratch = Scratch(labelled.sparkSession, "urls")
    urls = scratch.keep(every_fourth(labelled.select("url", "accepted").distinct(), scratch), "urls")
    scratch.drop("sorted")
    found: dict[bool, list] = {True: [], False: []}
    for r in counts(urls.where("NOT held")).toLocalIterator():
        found[r.accepted] += [(r.context, x.char, x.n) for x in r.next]
    model = UrlRatio([], [], loss)
    model.yes, model.no = (UrlModel(counted=found[k]) for k in (True, False))
    have = {(r.accepted, r.held): r["count"] for r in urls.groupBy("accepted", "held").count().collect()}
    if all((k, True) in have or (k, False) in have for k in (True, False)):
        judged = [urls.where((F.col("accepted") == k) & (F.col("held") if (k, True) in have else F.lit(True))) for k in (True, False)]  # all, where there are too few
        scores = scratch.keep(scored(judged[0].unionByName(judged[1]), model), "scores")
        n = {k: have.get((k, True), have.get((k, False))) for k in (True, False)}
        keeps = scores.where("accepted").orderBy("score").limit(int(loss * n[True]) + 1).agg(F.max("score").alias("s")).first().s  # rejects at most that share
        gap = scores.where(~F.col("accepted") & (F.col("score") < keeps)).agg(F.max("score").alias("s")).first().s
        model.threshold = (keeps + gap) / 2 if gap is not None else keeps
        wrong = {r.accepted: r["count"] for r in scores.where((F.col("score") >= model.threshold) != F.col("accepted")).groupBy("accepted").count().collect()}
        model.held_back = {"accepted": n[True], "false_blocks": wrong.get(True, 0), "rejected": n[False], "misses": wrong.get(False, 0)}
        scratch.drop("scores")
    scratch.drop("urls")
    model.known.clear()
    return model


def labels(pages: DataFrame, rules=RULES, seeds=SEED_WORDS) -> DataFrame:
    """``(url, accepted)``: URLs with a seed word as rejected, others as accepted; none that only a rule blocks."""
    host, path = host_path(F.col("url"))
    _, says = rule_for(F.col("host"), F.col("path"), rules)
    rows = pages.where(F.length("url") > 0).select("url", host.alias("host"), path.alias("path"))
    seeded = F.regexp_like(F.lower("url"), F.lit("|".join(seeds)))
    return rows.select("url", F.when(seeded, False).when(~says.eqNullSafe(F.lit("block")), True).alias("accepted")).where("accepted is not null")


def judge(pages: DataFrame, model: UrlRatio, rules=RULES, key: str = "page_id") -> DataFrame:
    """``(key, host, path, rule, verdict, score)`` of every row; no shuffle."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            scores = [model.score(u.as_py() or "") for u in b.column("u")]
            yield pa.RecordBatch.from_arrays([*[b.column(c) for c in ("k", "u", "host", "path", "rule", "says")], pa.array(scores, pa.float64())], ["k", "u", "host", "path", "rule", "says", "score"])

    host, path = host_path(F.col("url"))
    rows = pages.select(F.col(key).alias("k"), F.col("url").alias("u"), host.alias("host"), path.alias("path"))
    rule, says = rule_for(F.col("host"), F.col("path"), rules)
    rows = rows.select("k", "u", "host", "path", rule.alias("rule"), says.alias("says"))
    kind = pages.schema[key].dataType.simpleString()
    out = rows.mapInArrow(run, f"k {kind}, u string, host string, path string, rule string, says string, score double")
    own = F.when((F.length("u") > 0) & (F.col("score") < F.lit(model.threshold)), "block").otherwise("allow")
    return out.select(F.col("k").alias(key), "host", "path", "rule", F.coalesce("says", own).alias("verdict"), "score")


def op7_url_filter(spark, sf_dir: str) -> DataFrame:
    pages = spark.read.parquet(f"{sf_dir}/pages.parquet").select("page_id", "url")
    return judge(pages, fit(labels(pages)))
