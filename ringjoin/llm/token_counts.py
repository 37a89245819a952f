"""Operator 1: token counts with a whole-token shortcut.

Texts are cut where no vocabulary piece can reach across: before a run of word marks and around line feeds. A vocabulary string
that is proven (once per worker, by encoding it alone) to come out as one token counts 1 wherever it is such a pre-token; every
other pre-token is merged once and its count remembered in a table of bounded size.

Defined cases: null or empty texts have 0 bytes and 0 tokens; repeated rows are counted each; an empty table gives no rows.
"""

from __future__ import annotations

import re
from collections.abc import Iterator
from functools import lru_cache

import pyarrow as pa
from pyspark.sql import DataFrame, functions as F

from ringjoin.llm.vocab import find

MODEL = "piece_bpe_32k.model"
LIMIT = 4096
REMEMBERED = 200_000  # pre-tokens a worker remembers
LONGEST = 48  # characters of those
MARK = "▁"


class PieceCounter(dict):
    """Pre-token -> number of tokens. Proven whole tokens are there from the start, others are merged when first seen."""

    def __init__(self, model: str):
        import sentencepiece

        super().__init__()
        self.engine = sentencepiece.SentencePieceProcessor(model_file=find(model))
        pieces = [(i, self.engine.id_to_piece(i)) for i in range(self.engine.get_piece_size()) if not (self.engine.is_control(i) or self.engine.is_byte(i) or self.engine.is_unknown(i))]
        if any(MARK in p.lstrip(MARK) or "\n" in p for _, p in pieces):
            raise ValueError("a piece reaches across a word mark or a line feed: pre-tokens cannot be counted apart")
        self.whole = {p: 1 for i, p in pieces if self._ids(p) == [i]}
        self.update(self.whole)

    def _ids(self, token: str) -> list[int]:
        if token[0] == MARK:  # the engine puts one mark in front by itself
            return self.engine.encode(token[1:]) if len(token) > 1 else [self.engine.piece_to_id(MARK)]
        return self.engine.encode("\n" + token)[2:]

    def __missing__(self, token: str) -> int:
        n = 1 if token == "\n" else len(self._ids(token))
        if len(token) <= LONGEST:
            if len(self) >= len(self.whole) + REMEMBERED:
                self.clear()
                self.update(self.whole)
            self[token] = n
        return n

    split = re.compile(f"{MARK}*[^{MARK}\n]+|{MARK}+|\n").findall

    def count(self, text: str | None) -> int:
        return sum(map(self.__getitem__, self.split(MARK + text.replace(" ", MARK)))) if text else 0


@lru_cache(1)
def counter(model: str) -> PieceCounter:
    return PieceCounter(model)


def count_tokens(docs: DataFrame, model: str = MODEL, limit: int = LIMIT, key: str = "doc_id", text: str = "text") -> DataFrame:
    """``(key, n_bytes, n_tokens, over_limit)`` of every whole text; one pass, no shuffle."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        count = counter(model).count
        for b in batches:
            n = pa.array([count(t.as_py()) for t in b.column(2)], pa.int64())
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), n], ["k", "n_bytes", "n_tokens"])

    rows = docs.select(F.col(key).alias("k"), F.coalesce(F.octet_length(text), F.lit(0)).cast("long").alias("n_bytes"), F.col(text).alias("t"))
    out = rows.mapInArrow(run, f"k {docs.schema[key].dataType.simpleString()}, n_bytes long, n_tokens long")
    return out.select(F.col("k").alias(key), "n_bytes", "n_tokens", (F.col("n_tokens") > limit).alias("over_limit"))


def op1_token_counts(spark, sf_dir: str) -> DataFrame:
    return count_tokens(spark.read.parquet(f"{sf_dir}/documents.parquet"))
