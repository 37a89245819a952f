"""Poisson arrivals as a data source; nothing here needs a session, workers import it alone."""

from __future__ import annotations

import math

from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition


class PoissonSource(DataSource):
    """Arrivals with exponential gaps of mean ``gap_us`` microseconds, drawn from hashed numbers: the same on every run. ``rows`` of them in one
    partition; with ``spans`` above 1 so many partitions, each the arrivals of its own stretch of time (``rows * gap_us / spans`` long, so
    that about ``rows`` come in all)."""

    @classmethod
    def name(cls) -> str:
        return "poisson_arrivals"

    def schema(self) -> str:
        return "id long, us long"

    def reader(self, schema) -> DataSourceReader:
        return PoissonReader(int(self.options.get("rows", 1000)), int(self.options.get("gap_us", 20000)), int(self.options.get("seed", 1)), int(self.options.get("spans", 1)))


class PoissonReader(DataSourceReader):
    def __init__(self, rows: int, gap: int, seed: int, spans: int = 1):
        self.rows, self.gap, self.seed, self.spans = rows, gap, seed, spans

    def partitions(self):
        return [InputPartition(k) for k in range(self.spans)]

    def read(self, partition):
        k, mask = partition.value, 2**64 - 1
        at = k * (self.rows * self.gap // self.spans)
        end = (k + 1) * (self.rows * self.gap // self.spans)
        i = 0
        while self.spans > 1 or i < self.rows:
            h = ((i + (self.seed + k * 7919) * 1_000_003) * 0x9E3779B97F4A7C15) & mask
            h = ((h ^ (h >> 31)) * 0xBF58476D1CE4E5B9) & mask
            at += max(1, int(-math.log(((h >> 11) + 1) / 2**53) * self.gap))
            if self.spans > 1 and at >= end:
                return
            yield (k << 32 | i, at)
            i += 1
