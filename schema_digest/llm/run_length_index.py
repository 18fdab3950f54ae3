"""Suffix-array deduplication of bytes with a run-length index.

Each shard (see window_runs) lays the different contents it holds one after the other, sorts their suffixes, and
keeps of that only the run-compressed Burrows-Wheeler transform: the ends of its runs, and for each the text place and
the length of the match with its neighbour in suffix order. From these samples the matching statistics of every place
are streamed in text order: within a run of the transform, the match at a place is one shorter than at the place
before it, so the sample before a place gives it. Places whose best match with either neighbour reaches the window
are occurrences of a window that also starts elsewhere; so are all places of contents that occur more than once.
Repetitive shards have few runs, and contents that repeat whole are laid out once.

Plan: one pass that packs runs of windows, one shuffle, one task for each shard, and a join of the marked ranges to the documents.

Defined cases: a null text is empty; a text shorter than the window loses nothing; matches never cross rows; equal
rows count as occurrences of each other, whatever their doc_id, null included.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .frames import batch, shards_for
from .kernels import BYTE_VALUES, INVERSE, STEP, buffers, mix, powers, slices, sorted_suffixes, take_ranges, windows_of_rows
from .window_runs import covered, numbered, pack, ranges_by_row, runs, unpack, with_ranges

WIDTH, GRAM = 400, 32
SHARD_BYTES, FLUSH_BYTES, LAY_BYTES = 4 << 20, 6 << 20, 1 << 19
#: Not a byte of UTF-8.
BETWEEN = 255


def gram_hashes(flat: np.ndarray, size: int) -> np.ndarray:
    """The hash of the `size` bytes from each place on."""
    run = np.zeros(len(flat) + 1, np.uint64)
    np.cumsum(BYTE_VALUES[flat] * powers(STEP, len(flat)), out=run[1:])
    return mix((run[size:] - run[:-size]) * powers(INVERSE, max(0, len(flat) - size + 1)))


def several(grams: np.ndarray, at: np.ndarray, count: np.ndarray, least: np.ndarray, span: int) -> np.ndarray:
    """Whether a run has its minimum at more than one place; else none of its windows can equal another of it."""
    out = np.zeros(len(at), bool)
    for lo in range(0, len(at), 2048):
        some = slice(lo, lo + 2048)
        inside = np.arange(span)
        left = (grams[at[some, None] + inside] == least[some, None]).argmax(1) + at[some]
        end = at[some] + count[some] - 1
        right = end + span - 1 - (grams[end[:, None] + inside[::-1]] == least[some, None]).argmax(1)
        out[some] = left != right
    return out


def _deal(shards: int, width: int, gram: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in slices(batches, most=FLUSH_BYTES):
            flat, offsets = buffers(b.column(2))
            start, row = windows_of_rows(offsets, width)
            if not len(start):
                continue
            grams = gram_hashes(flat, gram)
            at, count, row, least = runs(grams, start, row, width - gram + 1)
            multiple = several(grams, at, count, least, width - gram + 1)
            shard = (least % np.uint64(shards)).astype(np.int64)
            order = np.argsort(shard, kind="stable")
            present, edges = np.unique(shard[order], return_index=True)
            edges = np.append(edges, len(order))
            keys = b.column(0).to_numpy()
            blobs = []
            for k, s in enumerate(present.tolist()):
                own = order[edges[k] : edges[k + 1]]
                content = flat[take_ranges(at[own], count[own] + width - 1)]
                blobs.append((s, pack(content, keys[row[own]], (at[own] - offsets[row[own]]).astype(np.int32), count[own].astype(np.int32), least[own], multiple[own])))
            yield batch(pa.schema([("shard", pa.int32()), ("blob", pa.binary())]), [x[0] for x in blobs], [x[1] for x in blobs])

    return run


def suffix_order(text: np.ndarray) -> np.ndarray:
    """The suffix array, by doubling (or tripling, where three ranks fit a number) from 8 bytes on; only suffixes that are still equal to others are sorted again."""
    n = len(text)
    padded = np.concatenate([text, np.zeros(8, np.uint8)])
    key = np.ndarray((n,), ">u8", padded.data, strides=(1,)).astype(np.uint64)
    return sorted_suffixes(key, 8)


def match_lengths(text: np.ndarray, a: np.ndarray, b: np.ndarray, leap: int = 128) -> np.ndarray:
    """The length of the common beginning of the suffixes at a and b: a few steps of 8 bytes, leaps by hashes, and steps again."""
    n = len(text)
    padded = np.concatenate([text, np.zeros(16, np.uint8)])
    word = np.ndarray((n + 8,), "<u8", padded.data, strides=(1,))
    block = gram_hashes(text, leap) if n > leap else np.zeros(0, np.uint64)
    out = np.zeros(len(a), np.int64)
    live, x, y = np.arange(len(a)), a.astype(np.int64), b.astype(np.int64)
    turn = 0
    while len(live):
        if turn == 4:
            far = np.arange(len(live))
            while len(far):
                far = far[np.maximum(x[far], y[far]) + leap <= n]
                far = far[block[x[far]] == block[y[far]]]
                x[far] += leap
                y[far] += leap
                out[live[far]] += leap
            on = np.maximum(x, y) < n
            live, x, y = live[on], x[on], y[on]
        turn += 1
        differ = word[x] ^ word[y]
        low = differ & (~differ + np.uint64(1))
        same = np.where(differ == 0, 8, np.bitwise_count(low - np.uint64(1)).astype(np.int64) // 8)
        same = np.minimum(same, n - np.maximum(x, y))
        out[live] += same
        on = same == 8
        live, x, y = live[on], x[on] + 8, y[on] + 8
        on = np.maximum(x, y) < n
        live, x, y = live[on], x[on], y[on]
    return out


class RunLengthIndex:
    """Ends of the runs of the Burrows-Wheeler transform with their text places and matches."""

    def __init__(self, text: np.ndarray):
        order = suffix_order(text)
        before = np.where(order > 0, text[order - 1], BETWEEN)
        change = np.flatnonzero(before[1:] != before[:-1]) + 1
        self.n, self.letters, self.lengths = len(text), before[np.append(0, change)], np.diff(np.concatenate([[0], change, [len(text)]]))
        # a transform has no predecessor for the first suffix of the text: treat it as an end of a run too
        zero = int(np.flatnonzero(order == 0)[0])
        head = np.append(False, before[1:] != before[:-1])
        head[[i for i in (zero, zero + 1) if 0 < i < len(text)]] = True
        heads = np.flatnonzero(head)
        self.head_place, self.tail_place = order[heads], order[heads - 1]
        self.match = match_lengths(text, self.head_place, self.tail_place)
        self.ends = (int(order[0]), int(order[-1]))

    def statistics(self) -> np.ndarray:
        """For each place the longest match with another place, streamed from the samples."""
        out = np.zeros(self.n, np.int64)
        for place, none in ((self.head_place, self.ends[0]), (self.tail_place, self.ends[1])):
            value = np.zeros(self.n, np.int64)
            known = np.zeros(self.n, bool)
            value[place], known[place], known[none] = self.match, True, True
            at = np.maximum.accumulate(np.where(known, np.arange(self.n), 0))
            out = np.maximum(out, value[at] - (np.arange(self.n) - at))
        return out


def repeated(contents: np.ndarray, size: np.ndarray, width: int) -> np.ndarray:
    """For contents laid in one array, which places begin a match of at least `width` within their own content."""
    ends = np.cumsum(size + 1)
    text = np.full(int(ends[-1]), BETWEEN, np.uint8)
    inside = take_ranges(ends - size - 1, size)
    text[inside] = contents
    longest = RunLengthIndex(text).statistics()
    return (longest[inside] >= width) & (np.repeat(ends - 1, size) - inside >= width)


def _mark(width: int):
    def run(t: pa.Table) -> pa.Table:
        parts = [unpack(x.as_py()) for x in t.column("blob")]
        least, multiple = np.concatenate([p[4] for p in parts]), np.concatenate([p[5] for p in parts])
        order = np.argsort(least, kind="stable")
        near = multiple.copy()
        equal = least[order][1:] == least[order][:-1]
        near[order[1:][equal]] = near[order[:-1][equal]] = True
        pieces, columns, done = [], [], 0
        for content, key, place, count, own, _ in parts:
            keep = np.flatnonzero(near[done : done + len(own)])
            done += len(own)
            size = count.astype(np.int64) + width - 1
            pieces.append(content[take_ranges((np.cumsum(size) - size)[keep], size[keep])])
            columns.append(np.stack([key[keep], place[keep].astype(np.int64), count[keep].astype(np.int64), own[keep].view(np.int64)]))
        del parts
        schema = pa.schema([("row_key", pa.int64()), ("ranges", pa.binary())])
        flat, (key, place, count, minimum) = np.concatenate(pieces), np.concatenate(columns, axis=1)
        if not len(key):
            return pa.Table.from_batches([batch(schema, [], [])])
        size = count + width - 1
        begin = np.cumsum(size) - size
        # contents that repeat whole: one of each is laid out
        raw = flat.tobytes()
        known: dict[bytes, int] = {}
        of = np.array([known.setdefault(raw[b : b + s], len(known)) for b, s in zip(begin.tolist(), size.tolist(), strict=True)])
        del known
        only, first_at = np.unique(of, return_index=True)
        times = np.bincount(of)
        distinct = size[first_at]
        hit = np.zeros(int(distinct.sum()), bool)
        lay = np.cumsum(distinct) - distinct
        # equal windows have equal minima, so contents of one minimum go together, LAY_BYTES at a time
        by = np.argsort(minimum[first_at], kind="stable")
        together = np.concatenate([[True], minimum[first_at][by][1:] != minimum[first_at][by][:-1]])
        total = np.cumsum(distinct[by] + 1)
        chunk = np.maximum.accumulate(np.where(together, (total - distinct[by] - 1) // LAY_BYTES, 0))
        for c in np.split(by, np.flatnonzero(np.diff(chunk)) + 1):
            own = take_ranges(begin[first_at[c]], distinct[c])
            hit[take_ranges(lay[c], distinct[c])] = repeated(flat[own], distinct[c], width)
        hit |= np.repeat(times[only] > 1, distinct)
        window = take_ranges(lay[of], count)
        marked = hit[window]
        row_key, ranges = ranges_by_row(np.repeat(key, count)[marked], take_ranges(place, count)[marked], width)
        return pa.Table.from_batches([batch(schema, row_key, ranges)])

    return run


def find(rows: DataFrame, width: int = WIDTH, gram: int = GRAM, shard_bytes: int = SHARD_BYTES) -> DataFrame:
    """row_key and ranges of bytes (pairs of little-endian int32) under windows that also start elsewhere."""
    dealt = rows.select("row_key", "doc_id", "text").mapInArrow(_deal(shards_for(rows, shard_bytes), width, gram), "shard int, blob binary")
    return dealt.groupBy("shard").applyInArrow(_mark(width), "row_key long, ranges binary")


def deduplicated(docs: DataFrame, width: int = WIDTH, gram: int = GRAM, shard_bytes: int = SHARD_BYTES) -> DataFrame:
    """doc_id, n_bytes, n_removed, n_spans, the bytes kept, and the removed ranges of bytes."""
    rows = numbered(docs)

    def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        schema = pa.schema([("doc_id", pa.int64()), ("n_bytes", pa.int64()), ("n_removed", pa.int64()), ("n_spans", pa.int64()), ("kept", pa.binary()), ("spans", pa.list_(pa.list_(pa.int32())))])
        for b in slices(batches):
            flat, offsets = buffers(b.column(1))
            removed, kept, spans = [], [], []
            for i, blobs in enumerate(b.column(2).to_pylist()):
                own = flat[offsets[i] : offsets[i + 1]]
                gone = covered(blobs, len(own))
                removed.append(int(gone.sum()))
                kept.append(own[~gone].tobytes())
                spans.append(np.flatnonzero(np.diff(np.concatenate([[0], gone, [0]]))).reshape(-1, 2).tolist())
            yield batch(schema, b.column(0), np.diff(offsets), removed, [len(s) for s in spans], kept, spans)

    return with_ranges(rows, find(rows, width, gram, shard_bytes)).mapInArrow(cut, "doc_id long, n_bytes long, n_removed long, n_spans long, kept binary, spans array<array<int>>")


def query(spark, sf_dir: str) -> DataFrame:
    out = deduplicated(spark.read.parquet(f"{sf_dir}/documents.parquet"))
    return out.select("doc_id", "n_bytes", "n_removed", "n_spans", F.sha2("kept", 256).alias("kept_sha256"))
