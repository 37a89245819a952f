"""Texts stay where they are while few of them are meant; beyond that the join by shuffle gives the same rows."""

import pytest

from ringjoin.llm import near_dedup
from ringjoin.llm.scratch import Scratch


class Watched(Scratch):
    """Keeps the plans of what is written."""

    def __init__(self, spark, label):
        super().__init__(spark, label)
        self.plans = {}

    def keep(self, df, name):
        self.plans[name] = df._jdf.queryExecution().optimizedPlan().toString()
        return super().keep(df, name)


@pytest.mark.parametrize("most", [1 << 21, 0])
def test_texts_do_not_move_for_a_few_ids(spark, monkeypatch, most):
    texts = [" ".join(f"w{i}x{j}" for j in range(90)) for i in range(40)]
    rows = [*enumerate(texts), (100, texts[3]), (101, texts[4] + " end"), (102, texts[4] + " end"), (5, texts[5]), (None, texts[6]), (103, None), (104, "")]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    monkeypatch.setattr(near_dedup, "FEW_IDS", most, raising=False)
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "256k")
    spark.conf.set("spark.sql.adaptive.enabled", "false")
    try:
        scratch = Watched(spark, "near")
        left = near_dedup.deduplicated(docs, scratch)
        hinted = ["strategy=broadcast" in scratch.plans[n] for n in ("lists", "left")] + ["strategy=broadcast" in left._jdf.queryExecution().optimizedPlan().toString()]
        assert hinted == [most > 0] * 3
        got = sorted((r.doc_id is None, r.doc_id or 0, r.text or "") for r in left.collect())
    finally:
        spark.conf.unset("spark.sql.autoBroadcastJoinThreshold")
        spark.conf.unset("spark.sql.adaptive.enabled")
    want = sorted((i is None, i or 0, t or "") for i, t in set(rows) if i not in (100, 101, 102))
    assert got == want
