"""The training-data operators against brute force, the libraries, and awkward inputs."""

import collections
import hashlib
import math
import random
import re

import numpy as np
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

from ringjoin.llm import bpe, components, mixing, near_dedup, pii, quality, suffix_dedup, token_counts, top_k, url_filter, vector_dedup
from ringjoin.llm.scratch import Scratch

AWKWARD = [None, "", " ", "a", "\n\n", "é" * 300, "a" * 20_000, "1 " * 9_000, "the cat sat on the mat. " * 40, "the cat sat on the mat. " * 40, "x@" + "a." * 4000, "<|endoftext|> ΣΑΣ 😀\u0301 <s>", "Und " * 2000]


def docs(spark, texts, **extra):
    rows = [(i, t, "en", f"src{i % 3}" if i % 5 else None, 0, *[v for v in extra.values()]) for i, t in enumerate(texts)]
    return spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long" + "".join(f", {k} string" for k in extra))


def ids(df, *cols):
    return sorted(tuple(r[c] for c in cols) for r in df.collect())


# --- 1 and 9


def test_counts_match_the_library(spark):
    from ringjoin import _tokenizer_assets
    import sentencepiece

    engine = sentencepiece.SentencePieceProcessor(model_file=_tokenizer_assets.path(token_counts.MODEL))
    got = token_counts.count_tokens(docs(spark, AWKWARD, n_tokens="clash", k="clash"))
    assert ids(got, "doc_id", "n_bytes", "n_tokens", "over_limit") == [(i, len((t or "").encode()), (n := len(engine.encode(t or ""))), n > 4096) for i, t in enumerate(AWKWARD)]
    assert token_counts.count_tokens(docs(spark, AWKWARD).limit(0)).count() == 0


def test_codec_matches_the_library(spark):
    from ringjoin import _tokenizer_assets
    from tokenizers import Tokenizer

    library, r = Tokenizer.from_file(_tokenizer_assets.path(bpe.MODEL)), random.Random(4)
    texts = AWKWARD + ["".join(chr(r.choice([r.randint(32, 0x24F), r.randint(32, 0x3000), 32])) for _ in range(60)) for _ in range(300)] + ["".join(r.choice("abtheing") for _ in range(r.randint(1, 60))) for _ in range(300)]
    sha = lambda s: hashlib.sha256(s.encode()).hexdigest()
    want = []
    for i, t in enumerate(texts):
        e = library.encode(t or "", add_special_tokens=False).ids
        want.append((i, len(e), sha(" ".join(map(str, e))), sha(library.decode(e, skip_special_tokens=False))))
    assert ids(bpe.digests(docs(spark, texts)), "doc_id", "n_tokens", "ids_sha256", "decoded_sha256") == want
    back = bpe.decode(bpe.encode(docs(spark, texts)))
    assert [(i, sha(t)) for i, t in ids(back, "doc_id", "text")] == [(i, d) for i, _, _, d in want]
    both = bpe.round_trip(docs(spark, texts, ids="clash", decoded="clash")).collect()
    assert sorted((x.doc_id, x.n_tokens, sha(" ".join(map(str, x.ids))), sha(x.decoded)) for x in both) == want
    empty = docs(spark, texts).limit(0)
    assert [f(empty).count() for f in (bpe.digests, bpe.round_trip, bpe.encode)] == [0, 0, 0] and bpe.decode(bpe.encode(empty)).count() == 0


def test_automaton_is_the_merge_process():
    """On a small vocabulary every word has the path that merging by rank gives."""
    symbols = bpe.byte_symbols()
    base = [s + e for s in symbols for e in ("", "|")]
    merges = [("a", "a"), ("a", "b"), ("aa", "b|"), ("b", "a"), ("ab", "a|"), ("aa", "aa")]
    vocabulary = {t: i for i, t in enumerate([*base, *[a + b for a, b in merges]])}
    auto = bpe.TokenAutomaton(vocabulary, merges, "|")
    rank = {m: k for k, m in enumerate(merges)}
    for n in range(1, 9):
        for bits in range(2**n):
            word = "".join("ab"[bits >> k & 1] for k in range(n))
            parts = [*word[:-1], word[-1] + "|"]
            while (best := min((rank.get(p, 99) for p in zip(parts, parts[1:])), default=99)) < 99:
                k = next(i for i, p in enumerate(zip(parts, parts[1:])) if rank.get(p) == best)
                parts[k : k + 2] = [parts[k] + parts[k + 1]]
            assert [auto.label[t] for t in auto.walk(word)] == parts


# --- 2


def shingle_counts(t):
    w = re.findall(r"[a-z0-9\x80-\U0010ffff]+", (t or "").lower())
    return collections.Counter(map(tuple, [w[i : i + 5] for i in range(len(w) - 4)] if len(w) >= 5 else ([w] if w else [])))


def idf_truth(sets):
    """The idf of common shingles by plain loops; only the choice of a family's least shingle asks the operator's hash."""
    count = collections.Counter(k for c in sets for k in c)
    common = {k for k, n in count.items() if n > 0.01 * len(sets)}
    least = {}
    for k in common:
        d = np.frombuffer(" ".join(k).encode(), np.uint8)
        least[k] = int(near_dedup._mix(near_dedup.shingles(d, np.zeros(1, int), np.array([len(d)]))[1] * near_dedup._MUL)[0])
    held = collections.defaultdict(set)
    for c in sets:
        w = {k: 1 + math.log(n) for k, n in c.items()}
        mostly = sum(x for k, x in w.items() if k in common) >= 0.5 * sum(w.values())
        family = min(least[k] for k in c if k in common) if c and mostly else frozenset(c.items())
        for k in [*c, "all"] if c else []:
            held[k].add(family)
    n = len(held["all"])
    return {k: max(0.05, min(1, math.log((n + 1) / len(held[k])) / math.log((n + 1) / max(0.01 * n, 1)))) for k in common}


def near_truth(texts):
    parent = list(range(len(texts)))

    def root(x):
        while parent[x] != x:
            x = parent[x]
        return x

    sets = [shingle_counts(t) for t in texts]
    idf = idf_truth(sets)
    weight = lambda c, k: (1 + math.log(c[k])) * idf.get(k, 1) if k in c else 0
    for i in range(len(texts)):
        for j in range(i):
            same = texts[i] and texts[i] == texts[j]
            keys = set(sets[i]) | set(sets[j])
            high = sum(max(weight(sets[i], k), weight(sets[j], k)) for k in keys)
            if same or (high and sum(min(weight(sets[i], k), weight(sets[j], k)) for k in keys) / high >= 0.8):
                a, b = sorted((root(i), root(j)))
                parent[b] = a
    return [root(i) for i in range(len(texts))]


def test_near_duplicates_match_all_pairs(spark):
    r = random.Random(7)
    word = lambda: "".join(r.choice("abcdefghij") for _ in range(5))
    base = [word() for _ in range(150)]

    def copy(n):
        w = list(base)
        for k in r.sample(range(150), n):
            w[k] = word()
        return " ".join(w)

    texts = [" ".join(word() for _ in range(120)) for _ in range(60)] + [copy(r.randint(1, 6)) for _ in range(30)] + [" ".join(base)] + [copy(5) for _ in range(10)]
    texts += [texts[3], texts[3], "", "", None, "!!!", "!!!", "one two", "one two", "ONE two."]
    got = near_dedup.near_classes(docs(spark, texts, id="clash", class_id="clash"), Scratch(spark, "t"))
    assert [c for _, c in ids(got, "doc_id", "class_id")] == near_truth(texts)
    kept = near_dedup.deduplicated(docs(spark, texts), Scratch(spark, "t"))
    assert sorted(r.doc_id for r in kept.collect()) == sorted(set(near_truth(texts)))
    assert near_dedup.near_classes(docs(spark, texts).limit(0), Scratch(spark, "t")).count() == 0


def test_consistent_sampling_estimates_weighted_jaccard():
    r = np.random.default_rng(1)
    h = r.integers(0, 2**63, 300).astype(np.uint64)
    w = r.uniform(0.5, 3, 300)
    a, b = np.arange(0, 220), np.arange(60, 300)
    vb = w[b] * r.uniform(0.8, 1.2, len(b))
    get = lambda k, x: near_dedup.bands_of(np.zeros(len(k), int), np.sort(h[k]), x[np.argsort(h[k])], 1, bands=1500, rows=1)[0]
    full_a, full_b = np.zeros(300), np.zeros(300)
    full_a[a], full_b[b] = w[a], vb
    truth = np.minimum(full_a, full_b).sum() / np.maximum(full_a, full_b).sum()
    assert abs((get(a, w[a]) == get(b, vb)).mean() - truth) < 0.05


def test_idf_of_common_shingles_is_exact(spark):
    r = random.Random(5)
    word = lambda: "".join(r.choice("abcdefghij") for _ in range(6))
    notice, base = " ".join(word() for _ in range(12)), [word() for _ in range(80)]
    texts = [" ".join(word() for _ in range(40)) + (f" {notice}" if i % 3 == 0 else "") for i in range(150)] + [" ".join([*base[:40], word(), *base[41:]]) for _ in range(30)]
    sets = [shingle_counts(t) for t in texts]
    want = idf_truth(sets)
    weights = near_dedup.Weights(*near_dedup.common_shingles(docs(spark, texts), Scratch(spark, "t"), "doc_id", "text"))
    assert len(weights.hashes) == len(want) and np.allclose(sorted(weights.idf), sorted(want.values()))
    # The notice stands in a third of all different texts; thirty copies of one text are nearly one family.
    assert min(want.values()) < 0.35 and max(want[tuple(base[k : k + 5])] for k in range(30)) > 0.6


def test_a_shared_notice_makes_no_near_copies(spark):
    r = random.Random(6)
    word = lambda: "".join(r.choice("abcdefghij") for _ in range(6))
    notice = " ".join(word() for _ in range(60))
    texts = [f"{notice} " + " ".join(word() for _ in range(9)) + (" " + " ".join(word() for _ in range(80)) if i > 10 else "") for i in range(60)] + [" ".join(word() for _ in range(50)) for _ in range(40)]
    sets = [shingle_counts(t) for t in texts]
    plain = lambda a, b: len(a & b) / len(a | b)
    assert max(plain(set(sets[0]), set(sets[k])) for k in range(1, 11)) > 0.7
    got = near_dedup.near_classes(docs(spark, texts), Scratch(spark, "t"))
    assert [c for _, c in ids(got, "doc_id", "class_id")] == near_truth(texts)


# --- 3


def base_spans(t):
    out = []
    for kind, pattern in (("email", r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+"), ("ip", r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)"), ("card", r"[0-9]([\x20-]?[0-9])+"), ("phone", r"\+[0-9][\x20().0-9-]+[0-9]")):
        for m in re.finditer(pattern, t or ""):
            d = re.sub("[^0-9]", "", m.group())
            twice = [int(c) * (1 + i % 2) for i, c in enumerate(reversed(d))]
            ok = {"email": True, "ip": kind == "ip" and all(len(x.lstrip("0")) < 4 and int(x.lstrip("0") or 0) <= 255 for x in m.group().split(".")), "card": 16 <= len(d) <= 19 and sum(x - 9 * (x > 9) for x in twice) % 10 == 0, "phone": 8 <= len(d) <= 15}[kind]
            if ok:
                out.append(f"{kind}:{m.start()}:{m.end()}")
    return out


def test_base_spans(spark):
    r = random.Random(3)
    texts = AWKWARD + ["é😀 a@b.c..d@e.f", "a@b.c_d@e.f.g-h x@y", "9" * 6000, "1.2.3.4.5.6.7.8 300.1.1.1 0001.2.3.255", "😀 4012888888881881 😀+1 (800) 555-1234"] + ["".join(r.choice("1.@a+- (é4") for _ in range(80)) for _ in range(300)]
    for row in pii.report(pii.detect(docs(spark, texts, _text="clash", m="clash").drop("_text"), Scratch(spark, "t"))).collect():
        want = base_spans(texts[row.doc_id])
        assert row.base_sha256 == hashlib.sha256(",".join(want).encode()).hexdigest()
        assert ",".join(s for s in row.spans.split(",") if not s.startswith("term")) == ",".join(want)


def test_disclosing_terms_are_found_and_replaced(spark):
    texts = [f"ask zorblax quint at q@z.io {w} please" for w in ("today", "soon", "later", "again", "now")] + [f"please ask about number {i} today or later" for i in range(200)]
    found = pii.detect(docs(spark, texts), Scratch(spark, "t"))
    clean = {r.doc_id: r.text for r in pii.sanitised(found).collect()}
    assert all("q@z.io" not in clean[i] and "zorblax" not in clean[i] and "[email]" in clean[i] and "please" in clean[i] for i in range(5))
    assert clean[9] == texts[9]


def test_terms_of_a_value_seen_once_are_judged(spark):
    texts = ["please ask zorblax at q@z.io today"] + [f"please ask about number {i} today or later" for i in range(200)]
    clean = {r.doc_id: r.text for r in pii.sanitised(pii.detect(docs(spark, texts), Scratch(spark, "t"))).collect()}
    assert "zorblax" not in clean[0] and "[email]" in clean[0] and "please ask" in clean[0] and "today" in clean[0] and clean[9] == texts[9]


def test_disclosing_terms_are_replaced_wherever_they_stand(spark):
    """A term that stands in twenty documents of a value and in one without it; one that meets the value by chance does not disclose it."""
    filler = "please ask about this number today or later and then once more about the same"
    texts = [f"zorblax {filler} at q@z.io {filler} {'Zorblax chance' if k == 0 else k}" for k in range(20)]
    texts += [f"{filler} zorblax", *[f"{filler} {i} {'chance' if i < 3 else ''}" for i in range(400)]]
    texts += [texts[0]]  # a copy changes nothing
    found = pii.detect(docs(spark, texts), Scratch(spark, "t"))
    spans = {r.doc_id: [s for s in r.spans.split(",") if s.startswith("term")] for r in pii.report(found).collect()}
    assert spans[0] == spans[421] and [texts[0][int(s.split(":")[1]) : int(s.split(":")[2])] for s in spans[0]] == ["zorblax", "at", "Zorblax"]
    assert spans[20] == [f"term:{len(filler) + 1}:{len(filler) + 8}"] and not any(spans[i] for i in range(21, 421))
    clean = {r.doc_id: r.text for r in pii.sanitised(found).collect()}
    assert not any("zorblax" in t.lower() for t in clean.values()) and clean[29] == texts[29]


def test_terms_match_counts_by_hand(spark):
    r = random.Random(5)
    word = lambda: "".join(r.choice("abcdef") for _ in range(r.choice([2, 3, 4])))
    texts = [" ".join(r.choice([word(), word(), f"u{r.randint(1, 4)}@x.io"] if i % 4 == 0 else [word()]) for _ in range(r.randint(1, 60))) for i in range(120)]
    texts += texts[:8] + [None, ""]
    words = lambda t: {w for w in re.findall(r"[a-z]+", re.sub(r"u\d@x\.io", " ", t or ""))}
    n_t = collections.Counter(w for t in texts for w in words(t))
    held = [(set(re.findall(r"u\d@x\.io", t or "")), words(t)) for t in texts]
    n_e, n_et = collections.Counter(e for v, _ in held for e in v), collections.Counter((e, w) for v, ws in held for e in v for w in ws)
    n = len(texts)
    gives = {w for (e, w), k in n_et.items() if math.log2(n * k / n_e[e] / n_t[w]) >= pii.DISCLOSES * math.log2(n / n_e[e])}
    assert 0 < len(gives) < len(n_t)
    for row in pii.report(pii.detect(docs(spark, texts), Scratch(spark, "t"))).collect():
        t = re.sub(r"u\d@x\.io", ".......", texts[row.doc_id] or "")
        want = [f"term:{m.start()}:{m.end()}" for m in re.finditer("[a-z]+", t) if m.group() in gives]
        assert [s for s in row.spans.split(",") if s.startswith("term")] == want


def test_personal_data_in_long_texts_and_empty_tables(spark):
    """Thousands of numbers and spans in one text, an empty table, null and repeated rows."""
    many = " ".join(f"n{i}@x.org {i} 10.0.{i % 256}.{i % 200}" for i in range(1500))
    numbers = " ".join(str(10**14 + i) for i in range(6000))
    texts = [many, numbers, None, "", "call +1 (800) 555-1234 or a@b.co"]
    d = docs(spark, texts + texts[-1:], spans="clash", _text="clash")
    found = pii.detect(d.drop("_text"), Scratch(spark, "t"))
    out = {x.doc_id: x for x in pii.report(found).collect()}
    assert [out[0].n_email, out[0].n_ip, out[1].n_card, out[2].n_phone] == [1500, 1500, 0, 0]
    for i, t in enumerate(texts):
        assert [s for s in out[i].spans.split(",") if s and not s.startswith("term")] == base_spans(t)
    clean = {x.doc_id: x.text for x in pii.sanitised(found).collect()}
    assert clean[0].count("[email]") == clean[0].count("[ip]") == 1500 and "@" not in clean[0] and clean[2] is None
    assert clean[4] == clean[5] and "[phone]" in clean[4] and "[email]" in clean[4]
    empty = pii.detect(docs(spark, texts).limit(0), Scratch(spark, "t"))
    assert pii.report(empty).count() == pii.sanitised(empty).count() == 0


# --- 4


def test_quality_separates_and_holds_out(spark):
    r = random.Random(2)
    good = ["\n".join(" ".join(r.choice(["the", "cat", "sat", "down"]) for _ in range(12)).capitalize() + "." for _ in range(r.randint(1, 8))) for _ in range(120)]
    bad = ["\n".join(" ".join(r.choice(["BUY", "NOW"]) + "!!" for _ in range(12)) for _ in range(r.randint(1, 8))) for _ in range(120)]
    d = docs(spark, good + bad + AWKWARD, score="clash")
    labels = spark.createDataFrame([(i, int(i < 120), 0) for i in range(240)], "doc_id long, quality int, toxic int")
    out = {r.doc_id: r for r in quality.score_quality(d, quality.fit(d, labels)).collect()}
    assert all(out[i].predicted == int(i < 120) for i in range(240))
    assert out[240].score == out[241].score == out[242].score == 0 and all(0 <= x.score <= 1 for x in out.values())
    import zlib

    assert all(x.held_out == (zlib.crc32(str(i).encode()) % 4 == 2) for i, x in out.items())
    assert isinstance(quality.fit(d, labels.where("quality = 1")), quality.Indifferent)


def plain_lines(text):
    """Features of a text's lines by plain loops, over bytes."""
    out, lines = [], text.encode().split(b"\n")
    for line in lines:
        words = re.findall(rb"[^ \t\n\r]+", line)
        spans = [m.start() for m in re.finditer(rb"[^ \t\n\r]+", line)]
        masses = [sum(c * c for c in w) for w in words]
        share = lambda k: k / max(len(line), 1)  # noqa: E731, B023
        row = [math.log1p(len(line)), *[share(sum(line.count(c.encode()) for c in chars)) for chars in quality.CLASSES], share(len(spans))]
        row += [sum(a == b for a, b in zip(masses, masses[1:])) / max(len(words), 1), float(bool(line) and 65 <= line[0] <= 90), float(not line)]
        twin = sum((len(x), sum(c * c for c in x if c not in b" \t\n\r")) == (len(line), sum(masses)) for x in lines) > 1
        out.append([*row, float(bool(line) and twin)])
    none = [0.0] * len(out[0])
    return [own + (out[i - 1] if i else none) + (out[i + 1] if i + 1 < len(out) else none) + [float(i == 0), float(i + 1 == len(out))] for i, own in enumerate(out)]


def test_scores_match_plain_loops(spark):
    """A document's score from features by plain loops and marginals by enumeration of all labellings."""
    r = random.Random(12)
    word = lambda: r.choice(["the", "Cat", "BUY!!", "sat.", "42", "a", "a"])
    texts = ["\n".join(" ".join(word() for _ in range(r.randint(0, 7))) for _ in range(r.randint(1, 5))) for _ in range(60)]
    d = docs(spark, texts)
    labels = spark.createDataFrame([(i, int("BUY" not in t), 0) for i, t in enumerate(texts)], "doc_id long, quality int, toxic int")
    field = quality.fit(d, labels)
    got = {x.doc_id: x.score for x in quality.score_quality(d, field).collect()}
    for i, t in enumerate(texts):
        x = (np.array(plain_lines(t), np.float32).astype(float) - field.mean) / field.spread
        gap, n = x @ field.weights[:-1] + field.weights[-1], len(x)
        mass, good = 0.0, np.zeros(n)
        for bits in range(2**n):
            y = [bits >> k & 1 for k in range(n)]
            w = math.exp(sum(g * v for g, v in zip(gap, y)) + sum(field.jump[a, b] for a, b in zip(y, y[1:])))
            mass, good = mass + w, good + w * np.array(y)
        size = np.array([len(line.encode()) for line in t.split("\n")])
        want = float((good / mass * size).sum() / max(size.sum(), 1)) if t.split() else 0.0
        assert got[i] == pytest.approx(want, abs=2e-4)
    assert quality.score_quality(d.limit(0), field).count() == 0 and isinstance(quality.fit(d.limit(0), labels.limit(0)), quality.Indifferent)


def test_marginals_match_enumeration():
    r = np.random.default_rng(0)
    gap, jump, lines = r.normal(size=7), r.normal(size=(2, 2)), np.array([3, 4])
    p, jumps, log_z = quality._marginals(gap, lines, jump)
    at, z, all_jumps = 0, 0.0, np.zeros((2, 2))
    for n in lines:
        total, hold, moves = 0.0, np.zeros(n), np.zeros((2, 2))
        for bits in range(2**n):
            y = [bits >> k & 1 for k in range(n)]
            e = math.exp(sum(gap[at + k] for k in range(n) if y[k]) + sum(jump[a, b] for a, b in zip(y, y[1:])))
            total, hold = total + e, hold + e * np.array(y)
            for a, b in zip(y, y[1:]):
                moves[a, b] += e
        assert np.allclose(p[at : at + n], hold / total)
        at, z, all_jumps = at + n, z + math.log(total), all_jumps + moves / total
    assert np.isclose(log_z, z) and np.allclose(jumps, all_jumps)


# --- 5


def test_targets_by_hand(spark):
    d = spark.createDataFrame([("a", 10), ("b", 100), ("c", 100), (None, 90)], "source string, source_size long")
    got = {r.source: r.target for r in mixing.targets(d).collect()}
    assert got["a"] == 30 and got["b"] == pytest.approx(270 * 2 / 8) and got["c"] == pytest.approx(270 / 8) and got[None] == pytest.approx(270 * 5 / 8)


def test_highest_quotients(spark):
    votes = [53, 24, 23, 7, 1, 0]
    parts = spark.createDataFrame([("g", i, float(v), 20) for i, v in enumerate(votes)], "g string, i int, v double, s long")
    want = [0] * 6
    for _ in range(20):
        k = max(range(6), key=lambda i: (votes[i] / (2 * want[i] + 1), -i))
        want[k] += 1
    assert [n for _, n in ids(mixing.apportion(parts, ["g"], ["i"], "v", "s", "n"), "i", "n")] == want


def test_mix(spark):
    texts = AWKWARD + [" ".join("w" * (1 + i % 4) for _ in range(5 + i % 60)) for i in range(400)]
    d = docs(spark, texts, size="clash", taken="clash")
    a, b = (sorted(map(str, mixing.mix(d, Scratch(spark, "t")).select("doc_id", "size", "source_size", "target", "taken").collect())) for _ in range(2))
    assert a == b
    out = mixing.mix(d, Scratch(spark, "t")).collect()
    assert len(out) == len(texts) and all(0 <= r.taken <= 3 * r.size for r in out)
    assert [r.size for r in sorted(out, key=lambda r: r.doc_id)] == [len(re.findall(r"[^\x20\x09-\x0D]+", t or "")) for t in texts]
    by = collections.defaultdict(int)
    for r in out:
        by[r.source] += r.taken
    assert all(abs(by[r.source] - r.target) <= max(2, 0.01 * r.target) for r in out)
    words = sum(len((r.text or "").split()) for r in mixing.mixed_documents(docs(spark, texts), Scratch(spark, "t")).collect())
    assert words == sum(r.taken for r in mixing.mix(docs(spark, texts), Scratch(spark, "t")).collect())
    assert mixing.mix(d.limit(0), Scratch(spark, "t")).count() == 0


def highest_quotients(votes, seats):
    """Seats by item one at a time; ties to the smaller item."""
    won = dict.fromkeys(votes, 0)
    for _ in range(seats):
        best = max(votes, key=lambda k: (votes[k] / (2 * won[k] + 1), [-ord(c) for c in k] if isinstance(k, str) else -k))
        won[best] += 1
    return won


def test_mix_matches_plain_loops(spark, monkeypatch):
    """Quotas down the tree, passes and chosen blocks by plain loops; Spark is only asked for its hashes."""
    monkeypatch.setattr(mixing, "SHARD_WORDS", 300)
    monkeypatch.setattr(mixing, "FANOUT", 3)
    monkeypatch.setattr(mixing, "FINE", 4)
    r = random.Random(4)
    rows = [(i % 390, " ".join(["w"] * r.choice([0, 1, 7, 40, 150])), r.choice("aaabbc")) for i in range(400)] + [(900, "w " * 3, "d"), (901, None, "e"), (902, "w " * 2000, "a")]
    d = spark.createDataFrame(rows, "doc_id long, text string, source string")
    seed, block = mixing.SEED, mixing.BLOCK_WORDS
    keyed = d.withColumn("key", F.xxhash64(F.lit(seed), "doc_id", F.xxhash64("text"))).withColumn("leaf", F.xxhash64(F.lit(seed + 1), "key")).collect()
    size = lambda t: len((t or "").split())
    total = collections.Counter()
    for x in keyed:
        total[x.source] += size(x.text)
    weight = {k: (5, 2, 1)[i % 3] for i, k in enumerate(sorted(total))}
    target, open_, left = {}, set(total), sum(total.values())
    while over := [k for k in open_ if left * weight[k] / sum(weight[x] for x in open_) > 3 * total[k]]:
        for k in over:
            target[k] = 3.0 * total[k]
        open_ -= set(over)
        left = sum(total.values()) - sum(target.values())
    target |= {k: left * weight[k] / sum(weight[x] for x in open_) for k in open_}
    blocks, unit = {}, {}
    for fine in (True, False):
        some = {k: t for k, t in target.items() if (t < 4 * block) == fine}
        step = 1 if fine else block
        blocks |= highest_quotients(some, round(sum(some.values()) / step))
        unit |= dict.fromkeys(some, step)
    leaves = {k: max(1, -(-n // 300)) for k, n in total.items()}
    depth = next(k for k in range(1, 20) if 3**k >= -(-max(total.values()) // 300))
    members = collections.defaultdict(list)
    for x in keyed:
        members[x.source, x.leaf % leaves[x.source]].append(x)
    words = {k: sum(size(x.text) for x in v) for k, v in members.items()}
    quota = {}
    for source in total:
        nodes = {0: blocks[source]}
        for level in range(1, depth + 1):
            under = collections.defaultdict(collections.Counter)
            for (s, leaf), n in words.items():
                if s == source:
                    under[leaf // 3 ** (depth - level + 1)][leaf // 3 ** (depth - level)] += n
            nodes = {k: n for node, votes in under.items() for k, n in (highest_quotients(votes, nodes[node]) if sum(votes.values()) else dict.fromkeys(votes, 0)).items()}
        quota |= {(source, leaf): min(n * unit[source], 3 * words[source, leaf]) for leaf, n in nodes.items()}
    cuts = [(s, leaf, at) for (s, leaf), n in words.items() for at in range(0, n, block)]
    turn = {tuple(x)[:3]: x.h for x in spark.createDataFrame(cuts, "s string, leaf long, at long").withColumn("h", F.xxhash64(F.lit(seed + 2), "s", "leaf", "at")).collect()}
    want = []
    for (source, leaf), docs_ in members.items():
        n, q = words[source, leaf], quota[source, leaf]
        passes, rest = divmod(q, n) if n else (0, 0)
        chosen = set()
        for at in sorted(range(0, n, block), key=lambda at: (turn[source, leaf, at], at)):
            some = min(block, n - at, rest)
            chosen |= set(range(at, at + some))
            rest -= some
        start = 0
        for x in sorted(docs_, key=lambda x: (x.key, x.doc_id, size(x.text))):
            k = size(x.text)
            want.append((x.doc_id, k, passes * k + len(chosen & set(range(start, start + k)))))
            start += k
    got = [(x.doc_id, x.size, x.taken) for x in mixing.mix(d, Scratch(spark, "t")).collect()]
    assert sorted(got) == sorted(want)
    assert sum(x[2] for x in want) > 0 and any(0 < t < k for _, k, t in want) and any(t > k for _, k, t in want)


# --- 6 and 10


def vectors(spark, rows):
    return spark.createDataFrame(rows, "vec_id long, embedding array<float>, label int")


def test_vector_links_match_all_pairs(spark):
    r = np.random.default_rng(5)
    base = r.normal(size=(40, 16))
    x = np.concatenate([base, base[:20] + r.normal(size=(20, 16)) * 0.15, base[:1].repeat(30, 0), base[1:2] + r.normal(size=(60, 16)) * 0.3]).astype(np.float32)
    rows = [(i, v.tolist(), int(i % 2)) for i, v in enumerate(x)]
    rows += [(1000, None, 0), (1001, [0.0] * 16, 0), (1002, [float("nan")] * 16, 0), (1003, rows[0][1], None), (1004, [None] * 16, 0), (1005, [1.0] * 8, 0), (1006, [], 0)]
    v = x.astype(float)
    cos = (v @ v.T) / np.linalg.norm(v, axis=1)[:, None] / np.linalg.norm(v, axis=1)[None]
    link = (cos >= 0.93) & (np.arange(len(v))[:, None] % 2 == np.arange(len(v))[None] % 2)
    np.fill_diagonal(link, False)
    part = np.arange(len(v))
    for _ in range(len(v)):
        part = np.array([min(part[i], *part[link[i]]) if link[i].any() else part[i] for i in range(len(v))])
    for block in (1024, 16):
        got = ids(vector_dedup.vector_links(vectors(spark, rows), Scratch(spark, "t"), block=block), "vec_id", "n_links", "component_id", "kept")
        assert got[: len(v)] == [(i, int(link[i].sum()), int(part[i]), bool(part[i] == i)) for i in range(len(v))]
        assert got[len(v) :] == [(i, 0, i, True) for i in range(1000, 1007)]
    assert vector_dedup.vector_links(vectors(spark, rows).limit(0), Scratch(spark, "t")).count() == 0


def test_links_at_the_threshold_and_clashing_columns(spark):
    """Cosines of exactly 0.6 and just below, against a threshold of 0.6; columns of the operator's own names; repeated rows."""
    rows = [(1, [1.0, 0.0], 7, "x", 1), (2, [3.0, 4.0], 7, "x", 1), (3, [0.5999999, 0.8000001], 7, "x", 1), (4, [1.0, 0.0], 7, "x", 1), (4, [1.0, 0.0], 7, "x", 1), (5, [1.0, 0.0], 8, "x", 1)]
    d = spark.createDataFrame(rows, "vec_id long, embedding array<double>, label int, rep string, n_links int")
    got = ids(vector_dedup.vector_links(d, Scratch(spark, "t"), cosine=0.6, tables=60, bits=2), "vec_id", "n_links", "component_id")
    # 1 and the two rows 4 link with each other and with 2; 2 and 3 are nearly parallel; 3 and 1 are just below.
    assert got == [(1, 3, 1), (2, 4, 1), (3, 1, 1), (4, 3, 1), (4, 3, 1), (5, 0, 5)]


def test_components(spark):
    r = random.Random(1)
    edges = [(i, i + 1) for i in range(40)] + [(100, 100 + k) for k in range(1, 30)] + [(r.randint(200, 260), r.randint(200, 260)) for _ in range(40)]
    parent = {x: x for e in edges for x in e}

    def root(x):
        while parent[x] != x:
            x = parent[x]
        return x

    for a, b in edges:
        lo, hi = sorted((root(a), root(b)))
        parent[hi] = lo
    got = dict(ids(components.connected_components(spark.createDataFrame(edges, "u long, v long"), Scratch(spark, "t")), "node", "component"))
    assert got == {x: root(x) for e in edges if e[0] != e[1] for x in e}


def test_top_k(spark):
    r = np.random.default_rng(2)
    x = np.round(r.normal(size=(130, 6)), 1)
    rows = [(i, v.tolist(), 0) for i, v in enumerate(x)] + [(500, None, 0), (501, [float("inf")] * 6, 0), (502, [None] * 6, 0), (520, [1.0] * 3, 0)]
    d = vectors(spark, rows).where(top_k.usable(top_k.F.col("embedding"))).select(top_k.F.col("vec_id").alias("id"), top_k.quantised(top_k.F.col("embedding")).alias("v"))
    q = np.floor(64 * x.astype(np.float32).astype(float)).astype(int)
    want = []
    for i in range(0, 130, 20):
        best = sorted((-int(q[i] @ q[j]), j) for j in range(130) if j != i)[:20]
        want += [(i, k + 1, j, -s) for k, (s, j) in enumerate(best)]
    assert ids(top_k.top_k(d.where("id % 20 = 0"), d, Scratch(spark, "t")), "query_id", "rank", "vec_id", "score") == want
    assert top_k.top_k(d.limit(0), d, Scratch(spark, "t")).count() == top_k.top_k(d, d.limit(0), Scratch(spark, "t")).count() == 0


def test_top_k_in_a_grid_with_ties_and_repeats(spark, monkeypatch):
    """Small tiles and blocks, a grid instead of a broadcast, equal scores in many tiles, repeated rows."""
    for name, value in (("TILE", 16), ("BLOCK", 2), ("MERGE", 3), ("BROADCAST_BYTES", 100), ("GRID_TILES", 2)):
        monkeypatch.setattr(top_k, name, value)
    r = random.Random(3)
    rows = [(i, [r.randint(-2, 2) for _ in range(3)]) for i in range(200)] + [(200, [1, 1, 1])] + [(40, [2, 2, 2])] * 2
    rows = [x for x in rows if x != (40, rows[40][1])]
    d = spark.createDataFrame(rows, "id long, v array<long>").repartition(4)
    want = []
    for q in range(0, 201, 20):
        mine = next(v for i, v in rows if i == q)
        best = sorted((-sum(a * b for a, b in zip(mine, v)), i) for i, v in rows if i != q)[:20]
        want += [(q, k + 1, i, -s) for k, (s, i) in enumerate(best)]
    got = top_k.top_k(d.where("id % 20 = 0"), d, Scratch(spark, "t"))
    assert ids(got, "query_id", "rank", "vec_id", "score") == want


# --- 7


def test_rules_and_hosts(spark):
    urls = ["http://A.Org/x", "https://sub.example.org/es/9", "http://example.org/en/17?x", "http://example.com/fr/1", "ftp://example.com/de/", "http://xorg/", "http://a.org", None, "", "nothing", "http://h?q/org/", "x://Y#z"]
    host, path = url_filter.host_path(url_filter.F.col("url"))
    d = spark.createDataFrame(list(enumerate(urls)), "page_id long, url string").select("page_id", host.alias("host"), path.alias("path"))
    rule, says = url_filter.rule_for(url_filter.F.col("host"), url_filter.F.col("path"))
    got = ids(d.select("page_id", "host", "path", rule.alias("rule"), says.alias("says")), "page_id", "host", "path", "rule", "says")
    assert [g[1:] for g in got] == [("a.org", "/x", "org/", "allow"), ("sub.example.org", "/es/9", "example.org/es/", "block"), ("example.org", "/en/17", "example.org/en/1", "block"), ("example.com", "/fr/1", "com/fr/", "allow"), ("example.com", "/de/", "com/de/", "block"), ("xorg", "/", None, None), ("a.org", "", None, None), ("", "", None, None), ("", "", None, None), ("", "", None, None), ("h", "", None, None), ("y", "", None, None)]


def test_url_model_generalises(spark):
    r = random.Random(1)
    good = [f"http://www.{r.choice(['garden', 'school', 'library'])}{i}.example/en/{i}" for i in range(300)]
    bad = [f"http://{r.choice(['casino', 'spam'])}-{r.choice(['win', 'farm'])}{i}.example/en/{i}" for i in range(300)]
    model = url_filter.UrlRatio(good, bad)
    assert not any(map(model.rejects, good)) and all(model.rejects(f"http://casino-farm{i}x.example/en/{i}") for i in range(1000, 1020))
    assert not url_filter.UrlRatio(good, []).rejects(bad[0])
    m = url_filter.UrlModel(good)
    for context in ("", "htt", "qqqqq", "www.g"):
        assert 0.5 < sum(m.probability(context, chr(c)) for c in range(32, 127)) <= 1.0001


def plain_probability(urls, context, char, order=5):
    """Witten-Bell by plain loops: counts what follows each ending of the context in all URLs."""
    p = 1 / 1024
    for k in range(order + 1):
        end = context[len(context) - k :]
        after = [u[i + k] for u in ("\x02" * order + x for x in urls) for i in range(order - k, len(u) - k) if u[i : i + k] == end]
        if k and len(after) < 2:
            return p
        kinds = len(set(after))
        p = (after.count(char) + kinds * p) / (len(after) + kinds) if after else p
    return p


def test_verdicts_match_a_plain_model(spark):
    r = random.Random(9)
    name = lambda: "".join(r.choice("aeiou") + r.choice("lmnrst") for _ in range(3))
    urls = [f"http://{name()}.example.{r.choice(['org', 'com', 'net'])}/{r.choice(['en', 'fr', 'de', 'es'])}/{r.randint(1, 40)}" for _ in range(90)]
    urls += [f"http://casino{k}.example.net/en/{k}" for k in range(8)] + [None, "", "no scheme", "http://", urls[0], urls[0], "http://é.example.net/x"]
    pages = spark.createDataFrame([(i, u, "clash", "clash", 1.0) for i, u in enumerate(urls)], "page_id long, url string, host string, verdict string, score double")
    labelled = {x.url: x.accepted for x in url_filter.labels(pages).collect()}
    says = {u: (True if re.match(r"http://[^/]*\.org/(?!es/|en/1)|http://[^/]*\.com/fr/", u) else False if re.match(r"http://[^/]*\.org/(es/|en/1)|http://[^/]*\.com/de/", u) else None) for u in urls if u}
    assert labelled == {u: "casino" not in u for u, v in says.items() if "casino" in u or v is not False}
    model = url_filter.fit(url_filter.labels(pages))
    split = lambda kind: [u for i, u in enumerate(sorted((u for u, v in labelled.items() if v == kind), key=lambda u: u[::-1])) if i % 4 != 3]
    yes, no = split(True), split(False)
    got = {x.page_id: x for x in url_filter.judge(pages, model).collect()}
    assert len(got) == len(urls)
    for i, u in enumerate(urls):
        if i % 5 == 0 or i >= 90:
            text = "\x02" * 5 + (u or "")
            want = sum(math.log(plain_probability(yes, text[k : k + 5], text[k + 5]) / plain_probability(no, text[k : k + 5], text[k + 5])) for k in range(len(u or ""))) / max(len(u or ""), 1)
            assert got[i].score == pytest.approx(want, abs=1e-9)
            ruled = says.get(u)
            assert got[i].verdict == ("block" if (ruled is False if ruled is not None else bool(u) and want < model.threshold) else "allow")
    assert model.held_back["accepted"] and model.held_back["false_blocks"] <= 1
    assert got[98].verdict == got[99].verdict == "allow" and (got[98].host, got[98].path, got[98].rule) == ("", "", None)
    assert url_filter.judge(pages.limit(0), model).count() == 0
    empty = url_filter.fit(url_filter.labels(pages.limit(0)))
    assert {x.verdict for x in url_filter.judge(pages.where("url like '%net%'"), empty).collect()} == {"allow"}


# --- 8


def removed(rows):
    """Brute force over (id, text): an equal string of a smaller id, or earlier in the same text."""
    least, out = {}, []
    windows = lambda d: (d[s : s + 100] for s in range(len(d) - 99))
    for i, t in rows:
        for w in windows((t or "").encode()):
            least[w] = min(least.get(w, i), i)
    for i, t in rows:
        d, seen = (t or "").encode(), set()
        edge = np.zeros(len(d) + 1, int)
        for s, w in enumerate(windows(d)):
            if least[w] < i or w in seen:
                edge[s] += 1
                edge[s + 100] -= 1
            seen.add(w)
        away = np.cumsum(edge[:-1]) > 0
        kept = np.frombuffer(d, np.uint8)[~away].tobytes()
        out.append((i, len(d), int(away.sum()), int(away[:1].sum() + (away[1:] & ~away[:-1]).sum()), kept))
    return sorted(out)


def test_repeated_strings(spark, monkeypatch):
    r = random.Random(2)
    noise = lambda n, of="abcdef ": "".join(r.choice(of) for _ in range(n))
    passage, short = noise(260), noise(60)
    texts = AWKWARD + [noise(r.randint(0, 200)) + passage + noise(r.randint(0, 150), "abc") for _ in range(80)]
    # A hot anchor between different neighbours, with pairs that share all of them; bytes of value 0.
    texts += [noise(90) + short + noise(90) for k in range(40)]
    near = [noise(70) for _ in range(6)]
    texts += [near[k % 6] + short + near[k // 6] for k in range(36)]
    texts += ["\0" * 130, "a" + "\0" * 99, "\0" * 99 + "b" * 50, "\0" * 110 + "b" * 50, "x" * 99 + "\0" * 40, "x" * 99 + "\0" * 41]
    want = removed(list(enumerate(texts)))
    for hot in (512, 3):
        monkeypatch.setattr(suffix_dedup, "HOT", hot)
        got = suffix_dedup.dedup_spans(docs(spark, texts, start="clash", row="clash", n="clash").repartition(3), Scratch(spark, "t"))
        assert [tuple(x) for x in sorted(got.collect())] == want
    assert suffix_dedup.dedup_spans(docs(spark, texts).limit(0), Scratch(spark, "t")).count() == 0


def test_rows_that_share_an_id_are_documents_of_their_own(spark, monkeypatch):
    r = random.Random(3)
    passage = "".join(r.choice("abcdefgh ") for _ in range(180))
    rows = [(2, passage), (2, "short"), (2, passage + "!"), (2, "x" + passage + passage), (2, passage), (7, passage), (7, "y" + passage[20:]), (9, None)]
    rows += [(5, passage[k : k + 120] + str(k)) for k in range(30)]
    schema = "doc_id long, text string"
    for hot in (512, 3):
        monkeypatch.setattr(suffix_dedup, "HOT", hot)
        got = suffix_dedup.dedup_spans(spark.createDataFrame(rows + [(None, passage), (None, passage)], schema).repartition(3), Scratch(spark, "t")).collect()
        assert sorted(tuple(x) for x in got if x.doc_id is not None) == removed(rows)
        assert [(x.n_removed, x.kept.decode()) for x in got if x.doc_id is None] == [(0, passage)] * 2


def test_transform_and_common_prefixes_by_hand():
    import io

    r = np.random.default_rng(4)
    n, width = 30, 130
    table = r.integers(97, 99, (n, width)).astype(np.uint8)
    table[r.integers(0, n, 12)] = table[0]
    table[5:9, :20] = suffix_dedup.NONE
    transform, prefixes = io.BytesIO(), io.BytesIO()
    places = suffix_dedup.Places(np.arange(n), np.zeros(n, int), np.zeros(n, int))
    late = {c: set(w.tolist()) for c, w in suffix_dedup.column_wise(lambda c: table[:, c].copy(), width, width, places, transform, prefixes)}
    rows = np.frombuffer(transform.getvalue(), np.uint8).reshape(width, n)
    common = np.frombuffer(prefixes.getvalue(), np.uint8).reshape(width + 1, n)[1:]
    for c in range(width):
        suffix = lambda i, at: table[i, at:].tobytes()
        at = width - 1 - c  # the round of this column
        before = sorted(range(n), key=lambda i: (suffix(i, c + 1), i))
        assert rows[at].tolist() == [int(table[i, c]) for i in before]
        now = sorted(range(n), key=lambda i: (suffix(i, c), i))
        for k in range(1, n):
            a, b = table[now[k - 1], c:], table[now[k], c:]
            same = (a == b) & (a != suffix_dedup.NONE)
            assert common[at][k] == min(int(np.append(same, False).argmin()), 100)
        full = {i: suffix(i, c)[:100] for i in range(n) if width - c >= 100 and table[i, c] != suffix_dedup.NONE}
        assert late.get(c, set()) == {i for i in full if any(full[j] == full[i] for j in full if j < i)}


def test_long_documents_are_cut_into_pieces(spark, monkeypatch):
    monkeypatch.setattr(suffix_dedup, "CHUNK", 150)
    text = "".join(random.Random(1).choice("abcdefgh") for _ in range(700))
    seen = []
    for base, offset, data, starts, ends in suffix_dedup._pieces(pa.array([text])):
        _, start, run, _, _ = suffix_dedup.anchors(data, starts, ends)
        seen += [s + offset + k for s, n in zip(start, run) for k in range(n)]
    assert seen == list(range(601))


# --- pipeline


def test_pipeline(spark):
    import corpus_pipeline

    sf = "/root/testdata/sf0.001"
    d = spark.read.parquet(f"{sf}/documents.parquet")
    cols = d.columns
    for k, (_, stage) in enumerate(corpus_pipeline.STAGES):
        d = stage(spark, d, sf)
        if k < len(corpus_pipeline.STAGES) - 1:
            assert d.columns == cols
    assert d.count() == corpus_pipeline.run(spark, sf).count() > 100
    for _, stage in corpus_pipeline.STAGES:
        assert stage(spark, spark.read.parquet(f"{sf}/documents.parquet").limit(0), sf).count() == 0
    rows = spark.createDataFrame([(1, None, None, None, None), (1, None, None, None, None), (None, "some words here", "en", "a", 15), (2, "some words here", "en", "a", 15), (2, "some words here", "en", "a", 15)], spark.read.parquet(f"{sf}/documents.parquet").schema)
    for _, stage in corpus_pipeline.STAGES:
        stage(spark, rows, sf).collect()


def test_url_models_count_all_labelled_urls(spark):
    """Counts and threshold over every labelled URL, 9,000 and more of a kind, against plain loops."""
    good = [f"https://site{i % 7}.org/page/{i}" for i in range(9000)]
    bad = [f"http://casino{i % 5}.biz/win?{i}" for i in range(400)]
    labelled = spark.createDataFrame([(u, True) for u in good] + [(u, False) for u in bad], "url string, accepted boolean")
    held = {u for kind in (good, bad) for i, u in enumerate(sorted(kind, key=lambda u: u[::-1])) if i % 4 == 3}
    model = url_filter.fit(labelled)
    assert model.yes.next == url_filter.UrlModel([u for u in good if u not in held]).next
    assert model.no.next == url_filter.UrlModel([u for u in bad if u not in held]).next
    scores = sorted(model.score(u) for u in good if u in held)
    keeps = scores[int(url_filter.LOSS * len(scores))]
    gap = [s for u in bad if u in held and (s := model.score(u)) < keeps]
    assert model.threshold == pytest.approx((keeps + max(gap)) / 2 if gap else keeps)
    assert (model.held_back["accepted"], model.held_back["rejected"]) == (len(scores), sum(u in held for u in bad))


def test_bands_do_not_depend_on_what_is_sampled_at_once(monkeypatch):
    """Documents of all sizes, in one piece or many, against one document at a time."""
    import numpy as np

    r = np.random.default_rng(3)
    doc = np.repeat(np.arange(1, 41), r.integers(1, 60, 40))
    h, w = r.integers(0, 2**64, len(doc), dtype=np.uint64), r.choice([0.3, 1.0, 1.7], len(doc))
    whole = near_dedup.bands_of(doc, h, w, 42)
    monkeypatch.setattr(near_dedup, "SHINGLES", 50)
    assert (near_dedup.bands_of(doc, h, w, 42) == whole).all() and not whole[[0, 41]].any()
    for d in range(1, 41):
        mine = doc == d
        assert (near_dedup.bands_of(np.zeros(mine.sum(), int), h[mine], w[mine], 1)[0] == whole[d]).all()
