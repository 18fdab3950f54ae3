"""Runs of windows, dealt to shards by their minimizers.

To find equal windows in a corpus, each window must meet its equals in one task. A window goes where the smallest hash
of the short grams inside it sends it: equal windows have equal minima, and neighbouring windows mostly share one, so
they travel together as a run, whose content is sent once instead of once a window. Rows are packed per task and
shard, so a shuffle moves few large compressed rows.
"""

from __future__ import annotations

import pickle

import numpy as np
import zstandard
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .kernels import sliding_minima


def numbered(docs: DataFrame) -> DataFrame:
    """row_key, doc_id, text: row_key is a hash of id and text, so it tells apart rows that share an id."""
    text = F.coalesce(F.col("text").cast("string"), F.lit(""))
    return docs.select(F.xxhash64(F.col("doc_id"), text).alias("row_key"), F.col("doc_id").cast("long").alias("doc_id"), text.alias("text"))


def runs(grams: np.ndarray, start: np.ndarray, row: np.ndarray, span: int) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """(first window, number of windows, row, minimum) of each run of windows with one minimum."""
    least = sliding_minima(grams, span)[start]
    new = np.ones(len(start), bool)
    new[1:] = (least[1:] != least[:-1]) | (row[1:] != row[:-1])
    lead = np.flatnonzero(new)
    return start[lead], np.diff(np.append(lead, len(start))), row[lead], least[lead]


#: Runs overlap, so what they send is larger than the texts; of zstandard's levels this one costs about a second more for 10 MB of text than the first.
LEVEL = 6


def pack(*arrays: np.ndarray) -> bytes:
    return zstandard.ZstdCompressor(level=LEVEL).compress(pickle.dumps(arrays, protocol=5))


def unpack(blob: bytes) -> tuple[np.ndarray, ...]:
    return pickle.loads(zstandard.ZstdDecompressor().decompress(blob))


def ranges_by_row(key: np.ndarray, place: np.ndarray, length: int) -> tuple[list[int], list[bytes]]:
    """For each key the places covered by windows that start at the given ones, as (start, end) pairs of int32 bytes."""
    if not len(key):
        return [], []
    order = np.lexsort((place, key))
    key, place = key[order], place[order]
    new = np.ones(len(key), bool)
    new[1:] = (key[1:] != key[:-1]) | (place[1:] > place[:-1] + length)
    lead = np.flatnonzero(new)
    last = np.append(lead[1:], len(key)) - 1
    pairs = np.stack([place[lead], place[last] + length], axis=1).astype("<i4")
    own = key[lead]
    edge = np.flatnonzero(np.concatenate([[True], own[1:] != own[:-1], [True]]))
    return [int(own[i]) for i in edge[:-1]], [pairs[i:j].tobytes() for i, j in zip(edge[:-1], edge[1:], strict=True)]


def covered(blobs: list[bytes] | None, n: int) -> np.ndarray:
    """Which of n places the ranges cover."""
    edge = np.zeros(n + 1, np.int64)
    for blob in blobs or ():
        pairs = np.frombuffer(blob, "<i4").reshape(-1, 2)
        np.add.at(edge, np.minimum(pairs[:, 0], n), 1)
        np.add.at(edge, np.minimum(pairs[:, 1], n), -1)
    return np.cumsum(edge[:n]) > 0


def with_ranges(rows: DataFrame, found: DataFrame) -> DataFrame:
    """doc_id, text and all ranges found for the row."""
    gathered = found.groupBy("row_key").agg(F.collect_list("ranges").alias("ranges"))
    return rows.join(gathered, "row_key", "left").select("doc_id", "text", "ranges")
