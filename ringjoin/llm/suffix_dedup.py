"""Operator 8: removal of repeated 100-byte strings by a column-wise multi-document suffix order.

Which strings can be equal is found by content: every 100-byte window is known by the position of its least 20-byte hash, and
equal windows have equal least hashes at equal offsets. Neighbouring windows with the same such anchor form one segment. Only anchors
that occur twice go on. The segments of an anchor are the documents of a collection, laid out with their anchors in one column, and
the collection's Burrows-Wheeler transform is built from the right, one symbol for each document and round: a round writes the symbols
that stand before the suffixes, in suffix order, which are the transform's next row; the stable distribution of that row gives
the order of the longer suffixes, and range minima over the last row of common prefixes give the next. Both go through sequential files.
Suffixes of different columns never meet: equal windows stand in one column. Windows whose common prefix reaches 100 bytes are equal; all
but the earliest go.

Anchors with more than ``HOT`` segments are dealt evenly over several collections. What isn't repeated in its collection goes on with
its bytes to the next round, where segments are parted by ranges of offsets and dealt by the bytes that all windows of a range hold (more of
them in each round, at last the whole window), until no key is hot. Every round builds the same transform.

The files are sequential and private to a task, of at most ``SEGMENTS`` rows a column; they are kept in the task's memory as executors may
not rely on folders of their own.

Defined cases: a null text counts as empty; texts under 100 bytes lose nothing; rows without an id stay whole and are no one's earlier
occurrence; rows that share an id but not the text are documents of their own, none of them earlier than the other; rows that share both have
one result; an empty table gives no rows; other columns are never looked at.
"""

from __future__ import annotations

import io
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, functions as F

from ringjoin.llm.near_dedup import _mix, _powers, _STEP
from ringjoin.llm.quality import parts
from ringjoin.llm.scratch import Scratch
from ringjoin.llm.vector_dedup import _whole_buckets

LENGTH = 100
GRAM = 20
OFFSETS = LENGTH - GRAM + 1  # places of an anchor in a window
HOT = 4096
CHUNK = 8 << 20  # bytes of a document looked at at once
SEGMENTS = 100_000  # in one collection
OUT = 1 << 16  # rows of a batch
NONE = 0xFF  # no byte of UTF-8: the segment has none in this column
RANGES = tuple(-(-OFFSETS // 2**k) for k in range(8))  # offsets that share a key, by round


def _rolling(data: np.ndarray, length: int, base: int = _STEP) -> np.ndarray:
    total = np.zeros(len(data) + 1, np.uint64)
    np.cumsum(_powers(base, len(data)) * (data.astype(np.uint64) + np.uint64(1)), out=total[1:])
    back = _powers(pow(base, -1, 2**64), len(data))
    return _mix((total[length:] - total[:-length]) * back[: len(total) - length])


def anchors(data: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> tuple[np.ndarray, ...]:
    """Adjacent documents -> segments: document, first window, number of windows, anchor hash, bytes from first window to anchor."""
    n = len(data)
    none = tuple(np.zeros(0, np.int64) for _ in range(5))
    if n < LENGTH:
        return none
    h = _rolling(data, GRAM)
    wide = LENGTH - GRAM + 1
    place = np.uint64(26)
    v = (h >> place << place) | np.arange(len(h), dtype=np.uint64)  # ties go to the leftmost
    padded = np.full(-(-len(v) // wide) * wide, np.uint64(2**64 - 1))
    padded[: len(v)] = v
    rows = padded.reshape(-1, wide)
    up = np.minimum.accumulate(rows, axis=1).ravel()
    down = np.minimum.accumulate(rows[:, ::-1], axis=1)[:, ::-1].ravel()
    count = len(v) - wide + 1
    at = (np.minimum(down[:count], up[wide - 1 : wide - 1 + count]) & np.uint64(2**26 - 1)).astype(np.int64)
    room = np.maximum(ends - starts - LENGTH + 1, 0)
    windows = np.repeat(starts - (np.cumsum(room) - room), room) + np.arange(room.sum())
    if not len(windows):
        return none
    doc, at = np.repeat(np.arange(len(starts)), room), at[windows]
    first = np.flatnonzero(np.concatenate([[True], (at[1:] != at[:-1]) | (doc[1:] != doc[:-1])]))
    run = np.diff(np.append(first, len(windows)))
    return doc[first], windows[first] - starts[doc[first]], run, h[at[first]].view(np.int64), at[first] - windows[first]


def _pieces(texts: pa.Array) -> Iterator[tuple[int, int, np.ndarray, np.ndarray, np.ndarray]]:
    """(number of the first document, offset in it, bytes, starts, ends); very long documents in overlapping pieces."""
    seen = 0
    for data, starts, ends in parts(texts):
        if len(data) <= CHUNK or len(starts) > 1:
            yield seen, 0, data, starts, ends
        else:
            for at in range(0, max(len(data) - LENGTH + 1, 1), CHUNK):
                piece = data[at : at + CHUNK + LENGTH - 1]
                yield seen, at, piece, np.zeros(1, np.int64), np.array([len(piece)])
        seen += len(starts)


def segments(docs: DataFrame) -> DataFrame:
    """``(doc, t)`` -> ``(m, doc, start, run, lead)``."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            ids = b.column(0).to_numpy()
            for base, offset, data, starts, ends in _pieces(b.column(1)):
                doc, start, many, m, lead = anchors(data, starts, ends)
                yield pa.RecordBatch.from_arrays([pa.array(m), pa.array(ids[base + doc]), pa.array((start + offset).astype(np.int32)), pa.array(many.astype(np.int8)), pa.array(lead.astype(np.int8))], ["m", "doc", "start", "run", "lead"])

    return docs.select("doc", "t").mapInArrow(run, "m long, doc long, start int, run byte, lead byte")


class Places:
    """Order of windows: by id, then row, then place; dense numbers."""

    def __init__(self, doc: np.ndarray, row: np.ndarray, place: np.ndarray):
        order = np.lexsort((place, row, doc))
        d, r, p = doc[order], row[order], place[order]
        new_doc = np.concatenate([[True], d[1:] != d[:-1]])
        new_row = new_doc | np.concatenate([[True], r[1:] != r[:-1]])
        new = new_row | np.concatenate([[True], p[1:] != p[:-1]])
        self.rank, self.doc, self.row = (np.empty(len(doc), np.int32) for _ in range(3))
        for out, x in ((self.rank, new), (self.doc, new_doc), (self.row, new_row)):
            out[order] = np.cumsum(x) - 1
        self.doc_of, self.row_of = (x[order][new] for x in (self.doc, self.row))  # by rank

    def late(self, members: np.ndarray, sizes: np.ndarray) -> np.ndarray:
        """Of classes of equal windows, one after another: those with an equal one of a smaller id, or earlier in the row."""
        begin = np.cumsum(sizes) - sizes
        rank = self.rank[members]
        first = np.repeat(np.minimum.reduceat(rank, begin), sizes)
        doc, row = self.doc[members], self.row[members]
        late = (doc > self.doc_of[first]) | ((row == self.row_of[first]) & (rank > first))
        apart = np.flatnonzero((doc == self.doc_of[first]) & (row != self.row_of[first]))  # rows that share the smallest id
        if len(apart):
            group = np.repeat(np.arange(len(sizes)), sizes)[apart]
            order = np.lexsort((rank[apart], row[apart], group))
            g, r, k = group[order], row[apart][order], rank[apart][order]
            opens = np.concatenate([[True], (g[1:] != g[:-1]) | (r[1:] != r[:-1])])
            lowest = k[np.flatnonzero(opens)][np.cumsum(opens) - 1]
            late[apart[order]] = k > lowest
        return members[late]


def column_wise(symbols, width: int, zero: int, places: Places, transform: io.BytesIO, prefixes: io.BytesIO) -> Iterator[tuple[int, np.ndarray]]:
    """Rounds from the last column to the first; ``symbols(c)`` reads column c, ``NONE`` where a document has no byte.

    A round appends a row to ``transform`` (what stands before the suffixes of the last round, in their order) and one to ``prefixes``
    (bytes that a suffix shares with the one before it, in the new order). Yields, for columns up to ``zero``, the documents whose suffix
    shares ``LENGTH`` bytes with that of an earlier one.
    """
    n = len(places.rank)
    order = np.arange(n)
    prefixes.write(bytes(n))
    for c in range(width - 1, -1, -1):
        row = symbols(c)[order]
        transform.write(row.tobytes())
        prefixes.seek(-n, io.SEEK_END)
        common = np.append(np.frombuffer(prefixes.read(n), np.uint8), np.uint8(0))
        old = np.argsort(row, kind="stable")
        low = np.minimum.reduceat(common, np.append(old + 1, n))[:n]
        order, s = order[old], row[old]
        common = np.zeros(n, np.uint8)
        common[1:] = np.where((s[1:] == s[:-1]) & (s[1:] != NONE), np.minimum(low[:-1], LENGTH - 1) + 1, 0)
        prefixes.write(common.tobytes())
        if c <= zero:
            begin = np.flatnonzero(common < LENGTH)
            if len(begin) < n:
                sizes = np.diff(np.append(begin, n))
                several = sizes > 1
                late = places.late(order[np.repeat(several, sizes)], sizes[several])
                if len(late):
                    yield c, late


def repeated(start: np.ndarray, run: np.ndarray, lead: np.ndarray, places: Places, blob: np.ndarray, at: np.ndarray) -> np.ndarray:
    """Flags of all windows of the segments, one after another: repeats an earlier one of the collection."""
    n, zero = len(start), LENGTH - GRAM
    width = zero + LENGTH
    opens = zero - lead  # columns that a segment covers
    closes = opens + run + LENGTH - 1
    flags = np.zeros(int(run.sum()), bool)
    base = np.cumsum(run) - run

    def symbols(c: int) -> np.ndarray:
        has = (opens <= c) & (c < closes)
        column = np.full(n, NONE, np.uint8)
        column[has] = blob[at[has] + c - opens[has]]
        return column

    with io.BytesIO() as transform, io.BytesIO() as prefixes:
        for c, who in column_wise(symbols, width, zero, places, transform, prefixes):
            flags[base[who] + c - opens[who]] = True
    return flags


def _gathered(blob: np.ndarray, begin: np.ndarray, size: np.ndarray) -> pa.Array:
    ends = np.cumsum(size)
    flat = blob[np.repeat(begin - (ends - size), size) + np.arange(size.sum())]
    return pa.Array.from_buffers(pa.binary(), len(size), [None, pa.py_buffer(np.concatenate([[0], ends]).astype(np.int32).tobytes()), pa.py_buffer(flat.tobytes())])


def _bytes_of(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """All bytes of a binary or string column and where each value begins (and the last ends)."""
    column = column.cast(pa.large_binary())
    cuts = np.frombuffer(column.buffers()[1], np.int64)[column.offset : column.offset + len(column) + 1]
    return np.frombuffer(column.buffers()[2] or b"", np.uint8), cuts


RUNS = "doc long, row long, start int, run int, lead int, bytes binary"
DEALT = f"key long, hot boolean, {RUNS}"


def repeats(dealt: DataFrame) -> DataFrame:
    """Segments ``DEALT`` sorted by key -> ``RUNS``: runs of repeated windows (no bytes), and of hot keys the runs that are left."""

    def solve(t: pa.Table) -> Iterator[pa.RecordBatch]:
        get = lambda c: t.column(c).combine_chunks()
        doc, row, hot = get("doc").to_numpy(), get("row").to_numpy(), get("hot").to_numpy(zero_copy_only=False)
        start, run, lead = (get(c).to_numpy().astype(np.int64) for c in ("start", "run", "lead"))
        blob, at = _bytes_of(get("bytes"))
        flags = repeated(start, run, lead, Places(doc, row, start + lead), blob, at[:-1])
        of = np.repeat(np.arange(len(run)), run)
        step = np.arange(len(of)) - np.repeat(np.cumsum(run) - run, run)
        first = np.flatnonzero(np.concatenate([[True], (flags[1:] != flags[:-1]) | (of[1:] != of[:-1])]))
        many, late, seg, skip = np.diff(np.append(first, len(of))), flags[first], of[first], step[first]
        gone = np.flatnonzero(late)
        if len(gone):
            s = seg[gone]
            yield batch(doc[s], row[s], start[s] + skip[gone], many[gone], None, pa.nulls(len(gone), pa.binary()))
        left = np.flatnonzero(~late & hot[seg])
        for i in range(0, len(left), OUT):
            k = left[i : i + OUT]
            s = seg[k]
            yield batch(doc[s], row[s], start[s] + skip[k], many[k], lead[s] - skip[k], _gathered(blob, at[s] + skip[k], many[k] + LENGTH - 1))

    def batch(doc, row, start, run, lead, data) -> pa.RecordBatch:
        lead = pa.nulls(len(doc), pa.int32()) if lead is None else pa.array(lead.astype(np.int32))
        return pa.RecordBatch.from_arrays([pa.array(doc), pa.array(row), pa.array(start.astype(np.int32)), pa.array(run.astype(np.int32)), lead, data], ["doc", "row", "start", "run", "lead", "bytes"])

    def run_(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, n = [], 0
        for t in _whole_buckets(batches):
            held.append(t)
            n += t.num_rows
            if n >= SEGMENTS:
                yield from solve(pa.concat_tables(held))
                held, n = [], 0
        if held:
            yield from solve(pa.concat_tables(held))

    return dealt.mapInArrow(run_, RUNS)


def cut(joined: DataFrame) -> DataFrame:
    """``(t, doc, row, wanted array<struct<key,hot,start,run,lead>>)`` -> one row for each segment with its bytes.

    Where rows share an id, a text also gets what was wanted of the others: whatever it holds there is true, so that does no harm."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            lists = b.column(3)
            s = lists.flatten()
            of = np.repeat(np.arange(b.num_rows), lists.value_lengths().to_numpy())
            data, at = _bytes_of(b.column(0))
            field = {c: s.field(c).to_numpy(zero_copy_only=False) for c in ("key", "hot", "start", "run", "lead")}
            size = field["run"].astype(np.int64) + LENGTH - 1
            inside = np.flatnonzero(field["start"] + size <= at[of + 1] - at[of])
            for i in range(0, len(inside), OUT):
                k = inside[i : i + OUT]
                who = pa.array(of[k])
                numbers = [pa.array(field[c][k].astype(np.int32)) for c in ("start", "run", "lead")]
                yield pa.RecordBatch.from_arrays([pa.array(field["key"][k]), pa.array(field["hot"][k]), b.column(1).take(who), b.column(2).take(who), *numbers, _gathered(data, at[of[k]] + field["start"][k], size[k])], ["key", "hot", "doc", "row", "start", "run", "lead", "bytes"])

    return joined.select("t", "doc", "row", "wanted").mapInArrow(run, DEALT)


def parted(left: DataFrame, level: int) -> DataFrame:
    """``RUNS`` with bytes -> ``(key, RUNS)``: cut at the bounds of offset ranges, dealt by the bytes that the range's windows share."""
    wide = RANGES[level]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            start, run, lead = (b.column(c).to_numpy().astype(np.int64) for c in (2, 3, 4))
            blob, at = _bytes_of(b.column(5))
            total = np.zeros(len(blob) + 1, np.uint64)
            np.cumsum(_powers(_STEP, len(blob)) * (blob.astype(np.uint64) + np.uint64(1)), out=total[1:])
            back = _powers(pow(_STEP, -1, 2**64), len(blob))
            low = (lead - run + 1) // wide
            pieces = lead // wide - low + 1
            of = np.repeat(np.arange(len(run)), pieces)
            part = low[of] + np.arange(len(of)) - np.repeat(np.cumsum(pieces) - pieces, pieces)
            begins, ends = part * wide, np.minimum(part * wide + wide, OFFSETS) - 1  # offsets of the range
            top, bottom = np.minimum(ends, lead[of]), np.maximum(begins, (lead - run + 1)[of])
            a, z = at[of] + lead[of] - begins, at[of] + lead[of] - ends + LENGTH
            a = np.minimum(a, len(blob) - 1)
            key = _mix(_mix((total[z] - total[a]) * back[a]) + (part * len(RANGES) + level).astype(np.uint64)).view(np.int64)
            skip, many = lead[of] - top, top - bottom + 1
            for i in range(0, len(of), OUT):
                k = slice(i, i + OUT)
                who = pa.array(of[k])
                numbers = [pa.array(x[k].astype(np.int32)) for x in (start[of] + skip, many, top)]
                yield pa.RecordBatch.from_arrays([pa.array(key[k]), b.column(0).take(who), b.column(1).take(who), *numbers, _gathered(blob, at[of[k]] + skip[k], many[k] + LENGTH - 1)], ["key", "doc", "row", "start", "run", "lead", "bytes"])

    return left.mapInArrow(run, f"key long, {RUNS}")


def _deal(segments: DataFrame, counts: DataFrame, key: str, even: bool = True) -> DataFrame:
    """Segments whose key occurs twice, with ``key`` and ``hot``: hot keys are dealt evenly over several."""
    shares = F.ceil(F.col("n") / HOT)
    hot = F.lit(even) & (shares > 1)
    dealt = F.when(hot, F.xxhash64(key, F.pmod(F.xxhash64("doc", "start"), shares))).otherwise(F.col(key))
    return segments.join(counts, key).select(dealt.alias("key"), hot.alias("hot"), *[c for c in segments.columns if c != key])


def repeated_windows(texts: DataFrame, scratch: Scratch) -> DataFrame:
    """``(doc, row, t)`` -> ``(doc, row, gone array<struct<start,run>>)``: runs of windows that occur earlier."""
    several = lambda found, key: found.groupBy(key).agg(F.count("*").alias("n")).where("n > 1")
    found = scratch.keep(segments(texts), "segments")
    counts = scratch.keep(several(found, "m"), "anchors")
    wanted = _deal(found, counts, "m").select("doc", F.struct("key", "hot", "start", "run", "lead").alias("w"))
    wanted = scratch.keep(wanted.groupBy("doc").agg(F.collect_set("w").alias("wanted")), "wanted")
    scratch.drop("segments", "anchors")
    dealt = cut(texts.join(wanted, "doc"))
    gone, level, turn, before = None, 0, 0, None
    while True:
        solved = scratch.keep(repeats(dealt.repartition("key").sortWithinPartitions("key")), f"solved{turn}")
        here = solved.where("bytes is null").select("doc", "row", "start", "run")
        gone = here if gone is None else gone.union(here)
        scratch.drop("wanted", f"parted{turn - 1}", f"keys{turn - 1}")
        level = min(level + 1, len(RANGES) - 1)
        pieces = scratch.keep(parted(solved.where("bytes is not null"), level), f"parted{turn}")
        counts = scratch.keep(several(pieces, "key"), f"keys{turn}")
        n = pieces.count()
        if counts.isEmpty():
            break
        # Whole windows as keys: each round leaves one in HOT, but for rows that share an id.
        dealt = _deal(pieces, counts, "key", even=level < len(RANGES) - 1 or before is None or n < before)
        before = n if level == len(RANGES) - 1 else None
        turn += 1
    kept = scratch.keep(gone.groupBy("doc", "row").agg(F.collect_set(F.struct("start", "run")).alias("gone")), "gone")
    scratch.drop(f"parted{turn}", f"keys{turn}", *[f"solved{k}" for k in range(turn + 1)])
    return kept


def without(joined: DataFrame) -> DataFrame:
    """``(doc, t, gone)`` -> ``(doc, n_bytes, n_removed, n_spans, kept binary)``; what overlaps is one span."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            size, removed, spans, kept = [], [], [], []
            for text, gone in zip(b.column(1), b.column(2), strict=True):
                data = np.frombuffer(text.as_buffer(), np.uint8)
                size.append(len(data))
                if not gone.is_valid:
                    removed.append(0)
                    spans.append(0)
                    kept.append(text.as_buffer().to_pybytes())
                    continue
                edge = np.zeros(len(data) + 1, np.int32)
                start, many = (gone.values.field(c).to_numpy().astype(np.int64) for c in ("start", "run"))
                np.add.at(edge, start, 1)
                np.add.at(edge, start + many + LENGTH - 1, -1)
                away = np.cumsum(edge[:-1]) > 0
                removed.append(int(away.sum()))
                spans.append(int(away[0]) + int((away[1:] & ~away[:-1]).sum()))
                kept.append(data[~away].tobytes())
            yield pa.RecordBatch.from_arrays([b.column(0), *[pa.array(x, pa.int64()) for x in (size, removed, spans)], pa.array(kept, pa.binary())], ["doc", "n_bytes", "n_removed", "n_spans", "kept"])

    return joined.select("doc", "t", "gone").mapInArrow(run, "doc long, n_bytes long, n_removed long, n_spans long, kept binary")


def dedup_spans(docs: DataFrame, scratch: Scratch, key: str = "doc_id", text: str = "text") -> DataFrame:
    """``(key, n_bytes, n_removed, n_spans, kept binary)`` of every row: ``kept`` is what is left of the text."""
    rows = docs.select(F.col(key).cast("long").alias("doc"), F.coalesce(F.col(text), F.lit("")).alias("t")).withColumn("row", F.xxhash64("t"))
    gone = repeated_windows(rows.where("doc is not null"), scratch)
    return without(rows.join(gone, ["doc", "row"], "left")).withColumnRenamed("doc", key)


def op8_suffix_dedup(spark, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text")
    return dedup_spans(docs, Scratch(spark, "suffix")).select("doc_id", "n_bytes", "n_removed", "n_spans", F.sha2("kept", 256).alias("kept_sha256"))
