"""What a Python worker keeps in memory. Spark uses a worker again for other stages and lets it wait beside the executor meanwhile, so what one
task leaves counts against every later one, also against stages without any Python."""

from __future__ import annotations

import ctypes
from collections.abc import Callable, Iterator

import pyarrow as pa

_kept: dict[str, dict] = {}


def kept(owner: str) -> dict:
    """What the worker keeps for an operator from task to task; that of all other operators goes."""
    for other in [k for k in _kept if k != owner]:
        del _kept[other]
    return _kept.setdefault(owner, {})


def give_back() -> None:
    """Freed memory goes back to the system: Arrow's pool and the C library hold it otherwise."""
    pa.default_memory_pool().release_unused()
    trim = getattr(ctypes.CDLL(None), "malloc_trim", None)  # the GNU library has it
    if trim:
        trim(0)


def lean(run: Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]], owner: str) -> Callable:
    """A function of batches that begins without what other operators keep, and ends without freed memory."""

    def task(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        kept(owner)
        try:
            yield from run(batches)
        finally:
            give_back()

    return task
