"""Substring deduplication with suffix trees over words, split by prefixes.

Suffixes are truncated to the window, since nothing deeper is asked for. Each shard (see window_runs) holds all
suffixes that begin with any of its windows' contents. In it, suffixes are split by prefixes of 1, 2, 4, 8, ... words:
a prefix that only one suffix has is a leaf and is not extended, one that several share is, up to the depth of a window. What is left
at that depth are the deep internal nodes, whose suffixes are the occurrences of one repeated window; of these, all
that start in a document with a larger id than the smallest are marked. Prefixes are worked on in groups of at most
SUFFIXES suffixes at once.

Plan: one pass that packs runs of windows, one shuffle of them, one task for each shard, and a join of the marked ranges
to the documents.

Defined cases: words are `[^\\x20\\x09-\\x0D]+`, unchanged; null and empty texts, and those of fewer words than a window, lose nothing;
occurrences within one document, or in rows of one doc_id, don't count against each other; rows with a null doc_id
neither mark nor are marked.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .frames import batch, shards_for
from .kernels import SPACE_WORDS, buffers, slices, take_ranges, window_hashes, windows_of_rows, word_hashes, words
from .window_runs import covered, numbered, pack, ranges_by_row, runs, unpack, with_ranges

WIDTH, GRAM = 13, 2
SHARD_BYTES, FLUSH_BYTES, SUFFIXES = 4 << 20, 6 << 20, 1 << 20


def _deal(shards: int, width: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in slices(batches, most=FLUSH_BYTES):
            flat, offsets = buffers(b.column(2))
            starts, ends, first = words(flat, offsets, SPACE_WORDS)
            hashes = word_hashes(flat, starts, ends)
            start, row = windows_of_rows(first, width)
            if not len(start):
                continue
            at, count, row, least = runs(window_hashes(hashes, GRAM), start, row, width - GRAM + 1)
            shard = (least % np.uint64(shards)).astype(np.int64)
            order = np.argsort(shard, kind="stable")
            present, edges = np.unique(shard[order], return_index=True)
            edges = np.append(edges, len(order))
            keys, ids = b.column(0).to_numpy(), b.column(1).to_numpy()
            low, high = starts[at], ends[at + count + width - 2]
            blobs = []
            for k, s in enumerate(present.tolist()):
                own = order[edges[k] : edges[k + 1]]
                content = flat[take_ranges(low[own], high[own] - low[own])]
                rows, local = np.unique(row[own], return_inverse=True)
                blobs.append((s, pack(content, (high[own] - low[own]).astype(np.int32), keys[rows], ids[rows], local.astype(np.int32), (at[own] - first[row[own]]).astype(np.int32), count[own].astype(np.int32), (least[own] >> np.uint64(32)).astype(np.uint32))))
            yield batch(pa.schema([("shard", pa.int32()), ("blob", pa.binary())]), [x[0] for x in blobs], [x[1] for x in blobs])

    return run


def deep_nodes(tokens: np.ndarray, suffix: np.ndarray, width: int) -> tuple[np.ndarray, np.ndarray]:
    """(suffixes below nodes of depth `width`, number of the node of each), for suffixes given by their first place."""
    # the node of each suffix at the depth reached so far; those alone in theirs are leaves and go no further
    node, depth = np.unique(tokens[suffix], return_inverse=True)[1], 1
    while len(suffix):
        size = np.bincount(node)
        stay = size[node] > 1
        suffix, node = suffix[stay], node[stay]
        if depth == width or not len(suffix):
            break
        step = min(depth, width - depth)
        # the next words of a suffix, as one number: dense codes of the tokens, folded pairwise
        ahead = tokens[suffix + depth]
        for i in range(1, step):
            ahead = np.unique(ahead * (int(tokens.max()) + 1) + tokens[suffix + depth + i], return_inverse=True)[1]
        node = np.unique(node * (int(ahead.max()) + 1) + ahead, return_inverse=True)[1]
        depth += step
    return suffix, node


def _mark(width: int):
    def run(t: pa.Table) -> pa.Table:
        parts = [unpack(x.as_py()) for x in t.column("blob")]
        least = np.concatenate([p[7] for p in parts])
        # a run whose minimum no other run has, has no equal window outside itself
        order = np.argsort(least, kind="stable")
        near = np.zeros(len(least), bool)
        equal = least[order][1:] == least[order][:-1]
        near[order[1:][equal]] = near[order[:-1][equal]] = True
        pieces, sizes, owners, places, counts, done = [], [], [], [], [], 0
        for content, length, keys, ids, local, place, count, own in parts:
            keep = np.flatnonzero(near[done : done + len(own)])
            done += len(own)
            length = length.astype(np.int64)
            pieces.append(content[take_ranges((np.cumsum(length) - length)[keep], length[keep])])
            sizes.append(length[keep])
            owners.append(np.stack([keys[local[keep]], ids[local[keep]]]))
            places.append(place[keep].astype(np.int64))
            counts.append(count[keep].astype(np.int64))
        del parts
        schema = pa.schema([("row_key", pa.int64()), ("ranges", pa.binary())])
        count, place, owner = np.concatenate(counts), np.concatenate(places), np.concatenate(owners, axis=1)
        if not len(count):
            return pa.Table.from_batches([batch(schema, [], [])])
        flat, length = np.concatenate(pieces), np.concatenate(sizes)
        del pieces, sizes
        starts, ends, _ = words(flat, np.concatenate([[0], np.cumsum(length)]), SPACE_WORDS)
        _, tokens = np.unique(word_hashes(flat, starts, ends), return_inverse=True)
        size = count + width - 1
        suffix = take_ranges(np.cumsum(size) - size, count)
        run_of = np.repeat(np.arange(len(count)), count)
        word = take_ranges(place, count)
        # groups of prefixes of one word with at most SUFFIXES suffixes (or one prefix)
        lead = tokens[suffix]
        amount = np.bincount(lead)
        group = (np.cumsum(amount) - amount) // SUFFIXES
        keys, marked = [], []
        back = np.full(int(tokens.size), -1)
        back[suffix] = np.arange(len(suffix))
        for g in np.unique(group[lead]):
            leaf, node = deep_nodes(tokens, suffix[group[lead] == g], width)
            if not len(leaf):
                continue
            at = back[leaf]
            doc = owner[1][run_of[at]]
            smallest = np.full(int(node.max()) + 1, np.iinfo(np.int64).max)
            np.minimum.at(smallest, node, doc)
            later = at[doc > smallest[node]]
            keys.append(owner[0][run_of[later]])
            marked.append(word[later])
        key, ranges = ranges_by_row(np.concatenate(keys), np.concatenate(marked), width) if keys else ([], [])
        return pa.Table.from_batches([batch(schema, key, ranges)])

    return run


def find(rows: DataFrame, width: int = WIDTH, shard_bytes: int = SHARD_BYTES) -> DataFrame:
    """row_key and ranges of words (pairs of little-endian int32) that also start in a document of smaller id."""
    shards = shards_for(rows, shard_bytes)
    dealt = rows.where("doc_id IS NOT NULL").mapInArrow(_deal(shards, width), "shard int, blob binary")
    return dealt.groupBy("shard").applyInArrow(_mark(width), "row_key long, ranges binary")


def deduplicated(docs: DataFrame, width: int = WIDTH, shard_bytes: int = SHARD_BYTES) -> DataFrame:
    """doc_id, n_words, n_removed, the kept words joined by one space, and the removed ranges of words."""
    rows = numbered(docs)

    def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        schema = pa.schema([("doc_id", pa.int64()), ("n_words", pa.int64()), ("n_removed", pa.int64()), ("kept", pa.string()), ("spans", pa.list_(pa.list_(pa.int32())))])
        for b in slices(batches):
            flat, offsets = buffers(b.column(1))
            starts, ends, first = words(flat, offsets, SPACE_WORDS)
            raw, found = flat.tobytes(), b.column(2).to_pylist()
            removed, kept, spans = [], [], []
            for i, blobs in enumerate(found):
                s, e = starts[first[i] : first[i + 1]], ends[first[i] : first[i + 1]]
                gone = covered(blobs, len(s))
                stay = ~gone
                removed.append(int(gone.sum()))
                kept.append(b" ".join([raw[x:y] for x, y in zip(s[stay].tolist(), e[stay].tolist(), strict=True)]).decode())
                edge = np.flatnonzero(np.diff(np.concatenate([[0], gone, [0]])))
                spans.append(edge.reshape(-1, 2).tolist())
            yield batch(schema, b.column(0), np.diff(first), removed, kept, spans)

    return with_ranges(rows, find(rows, width, shard_bytes)).mapInArrow(cut, "doc_id long, n_words long, n_removed long, kept string, spans array<array<int>>")


def query(spark, sf_dir: str) -> DataFrame:
    out = deduplicated(spark.read.parquet(f"{sf_dir}/documents.parquet"))
    return out.select("doc_id", "n_words", "n_removed", F.sha2(F.col("kept").cast("binary"), 256).alias("kept_sha256"))
