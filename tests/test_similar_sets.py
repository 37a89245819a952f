import random

from ringjoin import similar_sets as S


def sets_of(spark, sets):
    return spark.createDataFrame(list(enumerate(sets)), "id long, words array<string>")


def alike(a, b):
    return len(set(a) & set(b)) / len(set(a) | set(b)) >= 0.8


def test_a_shared_rare_word_alone_sends_no_words(spark):
    """Forty sets share a word among their rarest ones and hardly more: they end inside the join on words."""
    rng = random.Random(5)
    pool = [f"w{i}" for i in range(30)]
    sets = [[*[f"own{i}_{j}" for j in range(4)], f"pair{i % 20}", *rng.sample(pool, 15)] for i in range(40)]
    rows = S.rarest(sets_of(spark, sets).select("id", S.F.size("words").alias("n"), S.F.transform("words", lambda w: S.F.xxhash64(w)).alias("hashes")), 0.8)
    by_id = {r.id: {k for k in r["keys"]} for r in rows.collect()}
    assert any(by_id[a] & by_id[b] for a in by_id for b in by_id if a < b)
    assert not any(alike(a, b) for i, a in enumerate(sets) for b in sets[:i]) and S.candidates(rows, 0.8).count() == 0


def test_hot_leaders_and_full_buckets_change_nothing(spark, monkeypatch):
    """Groups of near copies dealt over slots, and all words in four buckets, give the same pairs as all pairs of sets compared."""
    rng = random.Random(9)
    bases = [[f"é{b}.{i}" for i in range(rng.choice([5, 12, 30]))] for b in range(6)]
    sets = list({tuple(sorted({w if rng.random() > 0.06 else f"n{rng.randrange(40)}" for w in bases[k % 6]})) for k in range(90)}) + [("",)]
    want = {(i, j) for j, b in enumerate(sets) for i, a in enumerate(sets[:j]) if alike(a, b)}
    monkeypatch.setattr(S, "BUCKETS", 4)
    df = sets_of(spark, [list(s) for s in sets])
    assert want and {tuple(r)[1:] for r in S.alike_sets(df).collect() if r.link == "alike"} == want
    met = spark.createDataFrame([(i, j) for j in range(len(sets)) for i in range(j)], "id_0 long, id_1 long")
    assert S.placed(met, 50).select("slot").distinct().count() > 9
    assert {tuple(r) for r in S.compared(met, df, 0.8, 50).collect()} == want
