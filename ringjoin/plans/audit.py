"""What a plan does, counted from Spark's own physical plan: exchanges, loops over all pairs, Python steps, pushed filters, columns read.

The counts are of the plan before it runs, so they don't depend on the size of the tables except where Spark chooses broadcasts by size.
"""

from __future__ import annotations

import re
from collections.abc import Callable
from dataclasses import astuple, dataclass, fields

from pyspark.sql import DataFrame, SparkSession

# Names of Spark's physical operators.
PYTHON = ("MapInArrow", "MapInPandas", "ArrowEvalPython", "BatchEvalPython", "FlatMapGroupsInPandas", "FlatMapGroupsInArrow", "FlatMapCoGroupsInPandas", "FlatMapCoGroupsInArrow")
PAIRS = ("CartesianProduct", "BroadcastNestedLoopJoin")


@dataclass(frozen=True)
class Audit:
    shuffles: int
    broadcasts: int
    all_pairs: int
    python: int
    scans: int
    unpushed: int  # scans that push no filter
    columns: int  # the most columns that a scan reads


def physical(df: DataFrame) -> str:
    return df._jdf.queryExecution().executedPlan().toString()


def audit(df: DataFrame) -> Audit:
    text = physical(df)
    count = lambda *names: sum(len(re.findall(rf"\b{n}\b", text)) for n in names)
    scans = re.findall(r"FileScan .*", text)
    pushed = [s for s in scans if not re.search(r"PushedFilters: \[\]", s)]
    read = [len(re.findall(r"[\w.]+:", s.rpartition("ReadSchema: ")[2])) for s in scans]
    return Audit(count("Exchange"), count("BroadcastExchange"), count(*PAIRS), count(*PYTHON), len(scans), len(scans) - len(pushed), max(read, default=0))


def audited(spark: SparkSession, sf_dir: str, named: dict[str, Callable[[SparkSession, str], DataFrame]]) -> DataFrame:
    """One row for each query: its name and counts; nothing is run."""
    kinds = ", ".join(f"{f.name} int" for f in fields(Audit))
    return spark.createDataFrame([(name, *astuple(audit(q(spark, sf_dir)))) for name, q in named.items()], f"query string, {kinds}")
