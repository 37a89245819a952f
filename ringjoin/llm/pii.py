"""Operator 3: personal data and the terms that give it away. DataFrame functions only.

Base spans come from four fixed patterns. The method then protects the values found: over the whole corpus it counts in how many
documents a value, a term and both together occur, anywhere in the document. A term discloses a value when their pointwise mutual
information reaches ``DISCLOSES`` times the value's information content, however rarely either is seen: near to all that there is to know, as
a rare word meets a rare value by chance, and less would then do. Such terms get spans wherever they stand, also in documents without the value, and are generalised, or removed from ``REMOVES`` times on. A term is a word that
begins outside the base spans, which count as blanks.

Defined cases: a null text counts as empty and has no spans; repeated rows get the same spans each; an empty table gives no rows;
columns of the input other than the id and the text are never looked at.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, functions as F

from ringjoin.llm.scratch import Scratch

KINDS = ("email", "ip", "card", "phone")
# The four patterns, with possessive repeats (the same matches, no recursion and no quadratic rescans).
LOCAL = r"[A-Za-z0-9._%+-]"
PATTERNS = {
    "email": rf"(?:(?<!{LOCAL})|\G){LOCAL}++@[A-Za-z0-9-]++(?:\.[A-Za-z0-9-]++)++",
    "ip": r"(?<![0-9])[0-9]++\.[0-9]++\.[0-9]++\.[0-9]++",
    "card": r"[0-9](?:[\x20-]?[0-9])++",
    "phone": r"\+[0-9][\x20().0-9-]+[0-9]",
}
PART = r"0*(?:[0-9]{1,2}|1[0-9]{2}|2[0-4][0-9]|25[0-5])"
WORD = r"\p{L}[\p{L}\p{N}'-]*+"
DISCLOSES = 0.95
REMOVES = 0.98
CHUNK = 256
FREQUENT = 200_000
SPAN = "array<struct<start:int,end:int,m:string>>"
TERMS = "array<struct<start:int,end:int,ratio:double>>"


def gathered(pieces: Column, begin: Column, none: Column, step) -> Column:
    """A fold that lists things: ``step(at, piece)`` gives the next ``at`` and what to add (null: nothing). Lists grow in chunks of ``CHUNK``,
    so a text with very many of them costs little more than one with few."""

    def fold(acc: Column, x: Column) -> Column:
        at, here = step(acc["at"], x)
        fuller = F.concat(acc["now"], F.array(here))
        full = F.size(acc["now"]) >= CHUNK
        done = F.when(here.isNotNull() & full, F.concat(acc["done"], F.array(acc["now"]))).otherwise(acc["done"])
        now = F.when(here.isNull(), acc["now"]).when(full, F.array(here)).otherwise(fuller)
        return F.struct(at.alias("at"), now.alias("now"), done.alias("done"))

    lists = F.filter(F.array(none), lambda x: F.lit(False))
    return F.aggregate(pieces, F.struct(begin.alias("at"), none.alias("now"), lists.alias("done")), fold, lambda acc: F.concat(F.flatten(acc["done"]), acc["now"]))


def find_all(text: Column, pattern: str, keep=None) -> Column:
    """Leftmost non-overlapping matches (of those, what ``keep`` says) with code-point positions: what splitting leaves between them gives the
    gaps."""
    found = F.regexp_extract_all(text, F.lit(pattern), F.lit(0))
    gaps = F.slice(F.split(text, pattern, -1), F.lit(1), F.size(found))
    kept = (lambda m: F.lit(True)) if keep is None else keep
    pieces = F.zip_with(gaps, found, lambda g, m: F.struct(F.length(g).alias("g"), F.length(m).alias("n"), m.alias("m"), kept(F.struct(m.alias("m"))).alias("keep")))

    def step(at: Column, x: Column) -> tuple[Column, Column]:
        start = at + x["g"]
        return start + x["n"], F.when(x["keep"], F.struct(start.alias("start"), (start + x["n"]).alias("end"), x["m"].alias("m")))

    none = F.array().cast(SPAN)
    return F.when(F.regexp_like(text, F.lit(pattern)), gathered(pieces, F.lit(0), none, step)).otherwise(none)


def luhn(digits: Column) -> Column:
    def step(acc: Column, i: Column) -> Column:
        d = F.substring(digits, i, F.lit(1)).cast("int")
        twice = d * 2 - F.when(d > 4, 9).otherwise(0)
        return acc + F.when((F.length(digits) - i) % 2 == 1, twice).otherwise(d)

    return F.aggregate(F.sequence(F.lit(1), F.length(digits)), F.lit(0), step) % 10 == 0


def base_spans(text: Column, kind: str) -> Column:
    digits = lambda x: F.regexp_replace(x["m"], "[^0-9]", "")
    keep = {
        "email": lambda x: F.lit(True),
        "ip": lambda x: F.regexp_like(x["m"], F.lit(rf"^{PART}(?:\.{PART}){{3}}$")),
        "card": lambda x: F.when(F.length(digits(x)).between(16, 19), luhn(digits(x))).otherwise(False),
        "phone": lambda x: F.length(digits(x)).between(8, 15),
    }
    return find_all(text, PATTERNS[kind], keep[kind])


def row_of(key: str, text: str) -> Column:
    return F.xxhash64(key, F.coalesce(F.col(text), F.lit("")))


def with_base(docs: DataFrame, key: str, text: str) -> DataFrame:
    """``docs`` and ``_row`` (what tells rows apart), ``_text`` and ``_<kind>`` arrays of spans."""
    out = docs.withColumn("_text", F.coalesce(F.col(text), F.lit(""))).withColumn("_row", row_of(key, text))
    return out.withColumns({f"_{k}": base_spans(F.col("_text"), k) for k in KINDS})


def _placed(kind: str, value, name: str) -> Column:
    """Spans of a kind as structs of start, end and what ``value(span, kind)`` says."""
    return F.transform(F.col(f"_{kind}"), lambda x: F.struct(x["start"].alias("start"), x["end"].alias("end"), value(x, kind).alias(name)))


def rewritten(spans: Column, by) -> Column:
    """``_text`` with spans (in order) replaced by ``by(span, from)``, where ``from`` is the first place that no span before covers."""
    def step(at: Column, s: Column) -> tuple[Column, Column]:
        before = F.substring("_text", at + 1, F.greatest(s["start"] - at, F.lit(0)))
        return F.greatest(at, s["end"]), F.concat(before, by(s, F.greatest(at, s["start"])))

    ends = F.coalesce(F.array_max(F.transform(spans, lambda s: s["end"])), F.lit(0))
    pieces = gathered(spans, F.lit(0), F.array().cast("array<string>"), step)
    return F.when(F.size(spans) > 0, F.concat(F.array_join(pieces, ""), F.substring("_text", ends + 1, F.length("_text")))).otherwise(F.col("_text"))


def masked() -> Column:
    """``_text`` with every character of a base span a blank: positions stay."""
    spans = F.array_sort(F.concat(*[_placed(k, lambda x, kind: F.lit(0), "by") for k in KINDS]))
    return rewritten(spans, lambda s, start: F.repeat(F.lit(" "), F.greatest(s["end"] - start, F.lit(0))))


def vocabulary(found: DataFrame) -> DataFrame:
    """``(_row, _same, _e, _w)``: the different values and words of every row, as hashes; rows of one text have one ``_same``."""
    tagged = [F.transform(_placed(k, lambda x, kind: F.xxhash64(F.lit(kind), F.lower(x["m"])), "e"), lambda s: s["e"]) for k in KINDS]
    words = F.transform(F.regexp_extract_all("_masked", F.lit(WORD), F.lit(0)), lambda w: F.xxhash64(F.lower(w)))
    return found.withColumn("_masked", masked()).select("_row", F.xxhash64("_text").alias("_same"), F.array_distinct(F.concat(*tagged)).alias("_e"), F.array_distinct(words).alias("_w"))


def disclosing(rows: DataFrame, scratch: Scratch) -> tuple[DataFrame, DataFrame]:
    """``(t, ratio, outside)`` of the terms whose mutual information with some value reaches the threshold, from counts over all rows, and
    whether they also stand in rows without any value; and the frequent words, which disclose nothing.

    As a term and a value are together in at most all rows of the value, a term in more than ``N ** (1 - DISCLOSES) * n_e ** DISCLOSES``
    rows is below the threshold: such pairs are never made. Rows of one text are counted together.
    """
    total = float(max(rows.count(), 1))
    values = scratch.keep(rows.select(F.explode("_e").alias("e")).groupBy("e").agg(F.count("*").alias("n_e")).where(F.col("n_e") < total), "values")
    # A little above the bound: the exact comparison decides.
    most = lambda n_e: 1.000001 * total ** (1 - DISCLOSES) * F.pow(n_e, F.lit(DISCLOSES))
    bound = values.agg(most(F.max("n_e")).alias("b")).first().b or 0.0
    spread = scratch.keep(rows.select(F.explode("_w").alias("t")).groupBy("t").agg(F.count("*").alias("n_t")), "spread")
    # Words in more than 1/FREQUENT of all (row, word) pairs are fewer than FREQUENT: a proven bound, so their list may be broadcast.
    pairs = spread.agg(F.coalesce(F.sum("n_t"), F.lit(0)).alias("n")).first().n
    frequent = scratch.keep(spread.where(F.col("n_t") > max(bound, pairs / FREQUENT)).select("t"), "frequent")
    texts = rows.where(F.size("_e") > 0).groupBy("_same").agg(F.count("*").alias("m"), F.first("_e").alias("_e"), F.first("_w").alias("_w"))
    texts = scratch.keep(texts, "texts")
    held = texts.select("_same", "m", F.explode("_e").alias("e")).join(values, "e")
    words = texts.select("_same", F.explode("_w").alias("t")).join(F.broadcast(frequent), "t", "left_anti").join(spread.where(F.col("n_t") <= bound), "t")
    pairs = held.join(words, (held["_same"] == words["_same"]) & (F.col("n_t") <= most(F.col("n_e"))))
    both = pairs.groupBy("e", "t", "n_e", "n_t").agg(F.sum("m").alias("n_et"))
    content = F.log2(F.lit(total) / F.col("n_e"))
    shared = F.log2(F.lit(total) * F.col("n_et") / (F.col("n_e") * F.col("n_t")))
    gives = both.select("t", "n_t", (shared / content).alias("ratio")).where(F.col("ratio") >= DISCLOSES).groupBy("t").agg(F.max("ratio").alias("ratio"), F.first("n_t").alias("n_t"))
    gives = scratch.keep(gives, "gives")
    inside = texts.select("m", F.explode("_w").alias("t")).join(gives, "t").groupBy("t", "ratio", "n_t").agg(F.sum("m").alias("n_in"))
    return scratch.keep(inside.select("t", "ratio", (F.col("n_t") > F.col("n_in")).alias("outside")), "disclosing"), frequent


def term_spans() -> Column:
    """Every place of the terms of ``_gives`` in ``_masked``, in order."""
    gaps, found = F.split("_masked", WORD, -1), F.regexp_extract_all("_masked", F.lit(WORD), F.lit(0))
    pieces = F.zip_with(gaps, found, lambda g, m: F.struct(F.length(g).alias("g"), F.length(m).alias("n"), F.try_element_at("_gives", F.xxhash64(F.lower(m))).alias("ratio")))

    def step(at: Column, x: Column) -> tuple[Column, Column]:
        start = at + x["g"]
        return start + x["n"], F.when(x["ratio"].isNotNull(), F.struct(start.alias("start"), (start + x["n"]).alias("end"), x["ratio"].alias("ratio")))

    none = F.array().cast(TERMS)
    return F.when(F.col("_gives").isNotNull(), gathered(pieces, F.lit(0), none, step)).otherwise(none)


def detect(docs: DataFrame, scratch: Scratch, key: str = "doc_id", text: str = "text") -> DataFrame:
    """``docs`` with ``_text``, ``_<kind>`` spans and ``_term`` spans ``array<struct<start,end,ratio>>``."""
    rows = scratch.keep(vocabulary(with_base(docs.select(key, text), key, text)), "vocabulary")
    gives, frequent = disclosing(rows, scratch)
    # Most terms stand only beside values: the words of all other rows meet the few that don't.
    words = lambda some: some.select("_row", F.explode("_w").alias("t")).join(F.broadcast(frequent), "t", "left_anti")
    met = words(rows.where(F.size("_e") > 0)).join(gives.drop("outside"), "t").unionByName(words(rows.where(F.size("_e") == 0)).join(gives.where("outside").drop("outside"), "t"))
    # Stored as a map: built once for a row, not once for each word.
    terms = scratch.keep(met.groupBy("_row").agg(F.map_from_entries(F.collect_set(F.struct("t", "ratio"))).alias("_gives")), "terms")
    scratch.drop("vocabulary", "spread", "texts", "values", "frequent", "gives", "disclosing")
    rowed = docs.withColumn("_r", row_of(key, text)).join(terms.withColumnRenamed("_row", "_q"), F.col("_r") == F.col("_q"), "left").drop("_r", "_q")
    found = with_base(rowed, key, text).withColumn("_masked", masked())
    return found.withColumn("_term", term_spans()).drop("_row", "_masked", "_gives")


def written(kind: str) -> Column:
    """Spans of a kind as texts kind:start:end."""
    return F.transform(F.col(f"_{kind}"), lambda x: F.concat_ws(":", F.lit(kind), x["start"].cast("string"), x["end"].cast("string")))


def report(found: DataFrame, key: str = "doc_id") -> DataFrame:
    base = F.array_join(F.concat(*map(written, KINDS)), ",")
    spans = F.array_join(F.concat(*map(written, [*KINDS, "term"])), ",")
    return found.select(key, *[F.size(f"_{k}").cast("long").alias(f"n_{k}") for k in KINDS], F.sha2(base, 256).alias("base_sha256"), spans.alias("spans"))


def sanitised(found: DataFrame, text: str = "text") -> DataFrame:
    """The documents with every span generalised to its kind in brackets (or removed) and the helper columns gone."""
    as_kind = [_placed(k, lambda x, kind: F.lit(f"[{kind}]"), "by") for k in KINDS]
    as_term = F.transform("_term", lambda x: F.struct(x["start"].alias("start"), x["end"].alias("end"), F.when(x["ratio"] >= REMOVES, "").otherwise("[term]").alias("by")))

    spans = F.array_sort(F.concat(*as_kind, as_term))
    # Of overlapping spans the first one's mark stands for all.
    new = rewritten(spans, lambda s, start: F.when(start == s["start"], s["by"]).otherwise(""))
    out = found.withColumn(text, F.when(F.size(spans) > 0, new).otherwise(F.col(text)))
    if "n_chars" in out.columns:
        out = out.withColumn("n_chars", F.when(F.size(spans) > 0, F.length(text).cast("long")).otherwise(F.col("n_chars")))
    return out.drop("_text", "_term", *[f"_{k}" for k in KINDS])


def op3_pii(spark, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text")
    return report(detect(docs, Scratch(spark, "pii")))
