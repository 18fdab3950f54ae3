"""Benchmark decontamination with suffix arrays over shards of the training text.

Every shard of training text (a bounded slice of documents) gets the suffix array of all its words. Every suffix of the
test items is searched in it by binary search: its neighbours there hold its longest verbatim match, and where that
reaches a window, a second search gives the interval of all suffixes that begin with the window, thus all its occurrences.
Words are `[^\\x00-\\x2F\\x3A-\\x60\\x7B-\\x7F]+` after lower-casing A-Z.

`scan` gives each document's hit words, the items found and the matches with their places in both texts;
`longest_matches` the longest match of every test suffix in the whole corpus, of whatever length, and where it is.

Plan: one pass over the documents and no shuffle while the tests have at most BLOCK_BYTES, which is checked by
counting. Larger ones go block by block: the matches of each (one narrow row for each text that has any) are written to the shared
folder before the next block is read, so the driver and the tasks hold one block at a time, and are joined to the documents at the end.

Defined cases: null and empty texts have no words, in documents and items alike; an item with fewer words than the
width is one window; items that share an id count once; an item with a null id marks words but is not listed; repeated
documents are judged each for itself; an empty benchmark hits nothing.
"""

from __future__ import annotations

from collections.abc import Iterator
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .frames import batch, carried, checkpointed, with_row
from .kernels import ALNUM_WORDS, LOWER, buffers, slices, sorted_suffixes, take_ranges, word_hashes, words

WIDTH = 10
BLOCK_BYTES = 8 << 20
SHARD_BYTES = 3 << 20
_MATCH = pa.struct([("item_id", pa.string()), ("start", pa.int64()), ("end", pa.int64()), ("item_start", pa.int64())])


def hashed(flat: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(hash of each word, first word of each row and their number)."""
    flat = LOWER[flat]
    starts, ends, first = words(flat, offsets, ALNUM_WORDS)
    return word_hashes(flat, starts, ends), first


class Suite:
    """A block of test items: the words of each, and the windows that begin at them."""

    def __init__(self, ids: list[str | None], texts: list[str | None], width: int):
        self.ids = ids
        self.hashes, first = hashed(*buffers(pa.array([t or "" for t in texts], pa.string())))
        count = np.diff(first)
        self.item = np.repeat(np.arange(len(count)), count)
        self.at = np.arange(len(self.hashes)) - first[self.item]
        #: the number of words of the window that begins at each word; none begin near the end of an item
        self.size = np.where(self.at + width <= count[self.item], width, np.where((self.at == 0) & (count[self.item] < width), count[self.item], 0))

    def laid(self, vocabulary: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(codes of the words over a shard's vocabulary with a -1 after each item and for every other word, place of each)."""
        code = np.minimum(np.searchsorted(vocabulary, self.hashes), len(vocabulary) - 1)
        place = np.arange(len(self.hashes)) + self.item
        out = np.full(len(self.hashes) + len(self.ids) + 1, -1)
        out[place] = np.where(vocabulary[code] == self.hashes, code + 1, -1)
        return out, place


class Shard:
    """The suffix array of the words of some documents; a 0 after each keeps matches inside."""

    def __init__(self, hashes: np.ndarray, first: np.ndarray):
        self.first = first
        self.vocabulary, code = np.unique(hashes, return_inverse=True)
        self.row = np.repeat(np.arange(len(first) - 1), np.diff(first))
        self.text = np.zeros(len(code) + len(first), np.int64)
        self.place = np.arange(len(code)) + self.row
        self.text[self.place] = code + 1
        bits = (len(self.vocabulary) + 1).bit_length()
        per = min(8, 63 // bits)
        # 0 is the end of all texts
        padded = np.append(self.text + 1, np.zeros(per, np.int64))
        key = padded[: len(self.text)].copy()
        for i in range(1, per):
            key = key << bits | padded[i : i + len(self.text)]
        self.array = sorted_suffixes(key, per).astype(np.int64)

    def compare(self, test: np.ndarray, q: np.ndarray, s: np.ndarray, most: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(order of the test suffixes at q against the text suffixes at s, 0 if their first `most` words are equal; length of their match)."""
        order, same, live, step = np.zeros(len(q), np.int64), most.copy(), np.arange(len(q)), 0
        live = live[most > 0]
        while len(live):
            a, b = test[q[live] + step], self.text[s[live] + step]
            differ = a != b
            order[live[differ]] = np.sign(a - b)[differ]
            same[live[differ]] = step
            step += 1
            live = live[~differ]
            live = live[most[live] > step]
        return order, same

    def search(self, test: np.ndarray, q: np.ndarray, most: np.ndarray, after: bool) -> np.ndarray:
        """The first place in the suffix array whose suffix isn't before (or, with `after`, comes after) the first `most` words at q."""
        low, high = np.zeros(len(q), np.int64), np.full(len(q), len(self.array))
        while len(live := np.flatnonzero(low < high)):
            mid = (low[live] + high[live]) // 2
            order, _ = self.compare(test, q[live], self.array[mid], most[live])
            right = order >= 0 if after else order > 0
            low[live[right]] = mid[right] + 1
            high[live[~right]] = mid[~right]
        return low

    def longest(self, suite: Suite) -> tuple[np.ndarray, np.ndarray]:
        """(length of the longest match of each test suffix, its place in the text)."""
        test, q = suite.laid(self.vocabulary)
        rest = np.full(len(q), len(test))
        at = self.search(test, q, rest, False)
        best, where = np.zeros(len(q), np.int64), np.zeros(len(q), np.int64)
        for near in (at - 1, at):
            ok = np.flatnonzero((near >= 0) & (near < len(self.array)))
            place = self.array[near[ok]]
            _, same = self.compare(test, q[ok], place, rest[ok])
            more = same > best[ok]
            best[ok[more]], where[ok[more]] = same[more], place[more]
        return best, where

    def occurrences(self, suite: Suite) -> tuple[np.ndarray, np.ndarray]:
        """(test word, text word) of each occurrence of a window."""
        best, _ = self.longest(suite)
        some = np.flatnonzero((suite.size > 0) & (best >= suite.size))
        test, q = suite.laid(self.vocabulary)
        low, high = (self.search(test, q[some], suite.size[some], x) for x in (False, True))
        place = self.array[take_ranges(low, high - low)]
        return np.repeat(some, high - low), np.searchsorted(self.place, place)


def diagonals(suite: Suite, window: np.ndarray, place: np.ndarray, row: np.ndarray) -> tuple[np.ndarray, ...]:
    """(row, item, first word in the text, word after the last, first word in the item) of the maximal matches that overlapping windows make."""
    lag = place - suite.at[window]
    order = np.lexsort((place, lag, suite.item[window], row))
    p, w, r, d = place[order], window[order], row[order], lag[order]
    new = np.ones(len(p), bool)
    new[1:] = (r[1:] != r[:-1]) | (suite.item[w[1:]] != suite.item[w[:-1]]) | (d[1:] != d[:-1]) | (p[1:] > p[:-1] + 1)
    begin = np.flatnonzero(new)
    last = np.append(begin[1:], len(p))[: len(begin)] - 1
    return r[begin], suite.item[w[begin]], p[begin], p[last] + suite.size[w[last]], suite.at[w[begin]]


def merged(spans: list[tuple[int, int]]) -> list[tuple[int, int]]:
    out: list[list[int]] = []
    for s, e in sorted(spans):
        if out and s <= out[-1][1]:
            out[-1][1] = max(e, out[-1][1])
        else:
            out.append([s, e])
    return [tuple(x) for x in out]


def _found(b: pa.RecordBatch, suite: Suite) -> tuple[np.ndarray, list[list[tuple]]]:
    """(number of words, matches (item, start, end, start in the item)) of each text of a batch."""
    hashes, first = hashed(*buffers(b.column(b.schema.get_field_index("text"))))
    out: list[list[tuple]] = [[] for _ in range(b.num_rows)]
    if len(hashes) and len(suite.hashes):
        shard = Shard(hashes, first)
        window, word = shard.occurrences(suite)
        for r, item, s, e, i in zip(*[x.tolist() for x in diagonals(suite, window, word, shard.row[word])], strict=True):
            out[r].append((suite.ids[item], s - int(first[r]), e - int(first[r]), i))
    return np.diff(first), out


def _tests(benchmark: DataFrame) -> DataFrame:
    return benchmark.select(F.col("item_id").cast("string").alias("item_id"), F.coalesce(F.col("text").cast("string"), F.lit("")).alias("text"))


def _blocks(benchmark: DataFrame, width: int, block_bytes: int) -> tuple[int, Iterator[Suite]]:
    """How many blocks of tests there are, and one after the other."""
    tests = _tests(benchmark)
    size = tests.agg(F.sum(F.octet_length("text") + F.lit(32))).first()[0] or 0
    blocks = max(1, -(-size // block_bytes))

    def suites() -> Iterator[Suite]:
        for k in range(blocks):
            rows = tests.where(F.pmod(F.xxhash64("item_id", "text"), F.lit(blocks)) == k).collect()
            yield Suite([r[0] for r in rows], [r[1] for r in rows], width)

    return blocks, suites()


def _row(n: int, matches: list[tuple]) -> tuple:
    return n, merged([m[1:3] for m in matches]), sorted({m[0] for m in matches if m[0] is not None}), max((m[2] - m[1] for m in matches), default=0), sorted(matches, key=lambda m: (m[1], m[2], m[0] or "", m[3]))


_SPAN = pa.struct([("start", pa.int64()), ("end", pa.int64())])
_OUT = pa.schema([("row", pa.null()), ("n_words", pa.int64()), ("spans", pa.list_(_SPAN)), ("items", pa.list_(pa.string())), ("longest", pa.int64()), ("matches", pa.list_(_MATCH))])
_MATCHES = "matches array<struct<item_id: string, start: long, end: long, item_start: long>>"


def _batch(b: pa.RecordBatch, count, matches) -> pa.RecordBatch:
    n, spans, items, longest, own = map(list, zip(*[_row(int(c), m) for c, m in zip(count, matches, strict=True)], strict=True)) if b.num_rows else ([], [], [], [], [])
    as_dicts = lambda kind, rows: [[dict(zip(kind.names, x, strict=True)) for x in r] for r in rows]
    return batch(_OUT, b.column(0), n, as_dicts(_SPAN, spans), items, longest, as_dicts(_MATCH, own))


def scan(docs: DataFrame, benchmark: DataFrame, keep: list[str] | None = None, width: int = WIDTH, block_bytes: int = BLOCK_BYTES) -> DataFrame:
    """Each document's row, n_words, spans of hit words (start, end), items found in it, its longest verbatim match in words, and all maximal matches."""
    frame = carried(docs, keep)
    kept = with_row(frame, "n_words long", "spans array<struct<start: long, end: long>>", "items array<string>", "longest long", _MATCHES)
    blocks, suites = _blocks(benchmark, width, block_bytes)
    if blocks == 1:
        suite = next(suites)

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for b in slices(batches, most=SHARD_BYTES):
                yield _batch(b, *_found(b, suite))

        return frame.mapInArrow(run, kept)

    # what is found depends on the text alone, so a digest of it is the key
    digest = [F.xxhash64("text").alias("a"), F.xxhash64("text", F.lit(1)).alias("b")]
    parts = []
    for suite in suites:

        def one(batches: Iterator[pa.RecordBatch], suite: Suite = suite) -> Iterator[pa.RecordBatch]:
            for b in slices(batches, most=SHARD_BYTES):
                matches = _found(b, suite)[1]
                some = [i for i, m in enumerate(matches) if m]
                yield batch(pa.schema([("a", pa.int64()), ("b", pa.int64()), ("matches", pa.list_(_MATCH))]), *[b.column(c).take(pa.array(some, pa.int64())) for c in (0, 1)], [[dict(zip(_MATCH.names, x, strict=True)) for x in matches[i]] for i in some])

        parts.append(checkpointed(frame.select(*digest, "text").mapInArrow(one, f"a long, b long, {_MATCHES}")))
    found = reduce(DataFrame.unionByName, parts).groupBy("a", "b").agg(F.array_distinct(F.flatten(F.collect_list("matches"))).alias("matches"))
    joined = frame.select("row", "text", *digest).join(found, ["a", "b"], "left").select("row", "text", "matches")

    def finish(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in slices(batches, most=SHARD_BYTES):
            _, first = hashed(*buffers(b.column(1)))
            yield _batch(b, np.diff(first), [[tuple(x.values()) for x in m or ()] for m in b.column(2).to_pylist()])

    return joined.mapInArrow(finish, kept)


def longest_matches(docs: DataFrame, benchmark: DataFrame, block_bytes: int = BLOCK_BYTES) -> DataFrame:
    """item_id, item_start, n_words, doc_id, start: for every suffix of a test item its longest verbatim match in the documents (ties: smaller doc_id, then place), if any word matches."""
    frame, parts = carried(docs, ["doc_id"]), []
    schema = pa.schema([("item_id", pa.string()), ("item_start", pa.int64()), ("n_words", pa.int64()), ("doc_id", pa.int64()), ("start", pa.int64())])
    blocks, suites = _blocks(benchmark, WIDTH, block_bytes)
    for suite in suites:

        def run(batches: Iterator[pa.RecordBatch], suite: Suite = suite) -> Iterator[pa.RecordBatch]:
            for b in slices(batches, most=SHARD_BYTES):
                hashes, first = hashed(*buffers(b.column(1)))
                if len(hashes) and len(suite.hashes):
                    shard = Shard(hashes, first)
                    best, place = shard.longest(suite)
                    some = np.flatnonzero(best)
                    row = shard.row[np.searchsorted(shard.place, place[some])]
                    ids = b.column(0).field(0).cast(pa.int64()).take(pa.array(row))
                    yield batch(schema, [suite.ids[i] for i in suite.item[some]], suite.at[some], best[some], ids, place[some] - row - first[row])

        found = frame.mapInArrow(run, "item_id string, item_start long, n_words long, doc_id long, start long")
        best = found.groupBy("item_id", "item_start").agg(F.min(F.struct((-F.col("n_words")).alias("less"), "doc_id", "start")).alias("m")).select("item_id", "item_start", (-F.col("m.less")).alias("n_words"), "m.doc_id", "m.start")
        parts.append(checkpointed(best) if blocks > 1 else best)
    return reduce(DataFrame.unionByName, parts)


def n_hit():
    return F.aggregate("spans", F.lit(0).cast("long"), lambda a, s: a + s["end"] - s["start"])


def query(spark, sf_dir: str) -> DataFrame:
    read = lambda t: spark.read.parquet(f"{sf_dir}/{t}.parquet")
    out = scan(read("documents"), read("benchmark"), ["doc_id"])
    return out.select("row.doc_id", "n_words", n_hit().alias("n_hit"), F.size("items").cast("long").alias("n_items"), F.sha2(F.array_join(F.sort_array("items"), ","), 256).alias("items_sha256"), (F.size("spans") > 0).alias("contaminated"), "longest")


def remove_contaminated(spark, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The documents without any window of the benchmark."""
    return scan(docs, spark.read.parquet(f"{sf_dir}/benchmark.parquet")).where(F.size("spans") == 0).select("row.*")
