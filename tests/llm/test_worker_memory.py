"""What a Python worker holds at once and leaves behind."""

import os
import re
import subprocess
import sys
from pathlib import Path

import numpy as np
import pyarrow as pa

from ringjoin.llm import near_dedup, quality
from ringjoin.llm.scratch import ARROW_ROWS, Scratch


def test_parts_hold_some_bytes_at_a_time():
    """Every text once, in order and whole, of slices too; nulls are empty texts; only a longer text makes a larger part."""
    texts = pa.array([None, "", "aé" * 10, "b" * 95, None, "c" * 300, "d", "", None, *["e" * 40] * 7, None])
    for some in (texts, texts.slice(2, 9), texts.slice(0, 1), texts.slice(0, 0)):
        got = [(data, starts, ends) for data, starts, ends in quality.parts(some, 100)]
        assert [data[a:z].tobytes().decode() for data, starts, ends in got for a, z in zip(starts, ends, strict=True)] == [t or "" for t in some.to_pylist()]
        assert all(len(starts) == 1 or len(data) <= 100 for data, starts, ends in got)


def test_near_dedup_hands_over_few_rows_at_a_time(spark):
    """The sketches come a part at a time and beside their own ids; the session's setting is as before."""
    rows = [(i, " ".join(f"w{(i * 7 + j) % 97}" for j in range(300)) if i % 9 else "") for i in range(2500)]
    before = spark.conf.get(ARROW_ROWS)
    scratch = Scratch(spark, "near", 100)
    docs = spark.createDataFrame(rows, "doc_id long, text string").coalesce(1)
    sizes = scratch.keep(docs.mapInArrow(lambda batches: (pa.RecordBatch.from_arrays([pa.array([b.num_rows])], ["n"]) for b in batches), "n long"), "sizes")
    seen = [r.n for r in sizes.collect()]
    assert sum(seen) == 2500 and max(seen) == 100 and spark.conf.get(ARROW_ROWS) == before
    weights = near_dedup.Weights({}, 2500)
    got = {r.id: r.bands for r in scratch.keep(near_dedup.sketch(docs, weights, "doc_id", "text"), "sketches").collect()}
    assert sorted(got) == [i for i, t in rows if t]
    for i in (1, 700, 2499):
        raw = np.frombuffer(rows[i][1].encode(), np.uint8)
        doc, h, n = near_dedup.shingles(raw, np.array([0]), np.array([len(raw)]))
        assert got[i] == near_dedup.bands_of(doc, h, weights(h, n), 1).view(np.int64)[0].tolist()


WORKER = """
import re, sys
import numpy as np, pyarrow as pa
from ringjoin.llm import bpe, near_dedup
from ringjoin.llm.near_dedup import Weights

def held():
    return sum(map(int, re.findall(r"Pss_(?:Anon|Shmem): +(\\d+)", open("/proc/self/smaps_rollup").read()))) / 1024

class Frame:
    schema = {"doc_id": type("f", (), {"dataType": type("g", (), {"simpleString": staticmethod(lambda: "long")})})}
    def mapInArrow(self, run, kinds): self.run = run; return self
    def __getattr__(self, _): return lambda *a, **k: self

class Functions:
    def __getattr__(self, _): return lambda *a, **k: Functions()
    __gt__ = __and__ = lambda *a: Functions()

near_dedup.F = bpe.F = Functions()
r = np.random.default_rng(5)
words = ["".join(map(chr, r.integers(97, 123, r.integers(2, 12)))) for _ in range(40_000)]
texts = [" ".join(words[i] for i in r.integers(0, len(words), 500)) for _ in range(4000)]
def batches(*columns):
    b = pa.RecordBatch.from_arrays([pa.array(range(len(texts))), pa.array(texts)], ["k", "t"])
    yield pa.RecordBatch.from_arrays([b.column(c) for c in columns], [f"c{i}" for i in range(len(columns))])
begin = held()
f = Frame(); bpe.round_trip(f)
n = sum(b.num_rows for b in f.run(batches(0, 1)))
f = Frame(); near_dedup.shingle_lists(f, Weights({}, 4000))
n += sum(b.num_rows for b in f.run(batches(0, 1)))
print(n, round(held() - begin))
"""


def test_a_worker_keeps_little_for_the_next_stage():
    """A worker that encoded texts and then listed shingles waits with little more than it began with: no automaton, no freed memory."""
    if not Path("/proc/self/smaps_rollup").exists():
        return
    env = os.environ | {"PYTHONPATH": f"{Path(__file__).resolve().parents[2]}:{os.environ.get('PYTHONPATH', '')}", "OMP_NUM_THREADS": "1"}
    out = subprocess.run([sys.executable, "-c", WORKER], env=env, capture_output=True, text=True, timeout=300)
    n, more = map(int, re.fullmatch(r"(\d+) (\d+)\s*", out.stdout).groups()) if out.returncode == 0 else (0, out.stderr)
    assert n == 8000 and more < 60, (n, more)
