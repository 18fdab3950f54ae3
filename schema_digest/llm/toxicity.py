"""Toxicity scores from the nearest labelled examples by exact TF-IDF cosine.

A bounded sample of labelled rows (at most PER_CLASS of each class, those with the smallest hashes of their ids) gives
the examples. Their terms are all of their words and word beginnings; none is left out, neither of the examples nor of
the documents. A term weighs (1 + log tf) * idf * (1 + g), where idf is that of the whole corpus and g the
log-likelihood that the sample's labels gain by a split on the term, 0 for terms of no example. Norms are over all terms
of a text. The examples lie in an inverted index: postings for most terms, rows over all examples for the TERMS most
frequent ones, in blocks with the largest weight of each such term in each block. A query adds up its postings and
these maxima to bound the cosines in a block, evaluates the blocks of the highest bounds, and then only those whose bound
reaches the k-th best cosine so far, so its neighbours are exact. Queries go through the index many at a time.
The neighbours vote with weights that fall with distance and undo the sampling of the classes; a monotone map fitted
on the examples, each judged without itself, makes a probability of the share of the vote.

Terms that no example has enter only a document's norm. Their document frequencies are counted in OTHERS buckets of
their hashes, so where several share a bucket theirs is too high; it scales all cosines of a document alike.

Plan: sample ids (top-k), one semi join with the broadcast ids (at most 2 * PER_CLASS of them), one pass for document
frequencies, and one pass for the scores; the index (bounded by the sample) goes out with the tasks.

Defined cases: null and empty texts, and texts without a term of any example, get the share of the label among
examples without terms, or among all; labels that are null don't count; of several labels for a doc_id the highest counts; without any label of
one of the classes, every score is the share of the label among those given, or 0.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .frames import batch, carried, with_row
from .kernels import ALNUM_WORDS, BYTE_VALUES, INVERSE, LOWER, STEP, buffers, give_back, mix, powers, slices, words

PER_CLASS, TERMS, NEIGHBOURS, BLOCK = 512, 1024, 15, 64
#: Blocks that a query evaluates before it compares bounds, buckets for the terms of no example, and queries and terms at once.
AHEAD, OTHERS, QUERIES, AT_ONCE = 2, 1 << 17, 32, 1 << 14
#: Bytes of text at a time: a term takes many more in numbers.
TEXT = 1 << 19
TERM_BITS, ROWS = 52, 4096
#: The sizes in bytes of word beginnings.
STEMS = (4, 5, 6, 7, 8)
#: Documents of this score or more are called toxic.
CUT = 0.7


def held_out(doc_id: str = "doc_id"):
    return F.pmod(F.crc32(F.col(doc_id).cast("string")), F.lit(3)) == 1


def of_rows(column: pa.Array) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(distinct terms of each row, their counts, first of each row and their number at the end).

    The terms are the words and their proper beginnings of STEMS bytes, as hashes of TERM_BITS bits, so that row and
    term of ROWS rows fit one number, which one sort puts in order.
    """
    flat, offsets = buffers(column)
    flat = LOWER[flat]
    starts, ends, first = words(flat, offsets, ALNUM_WORDS)
    run = np.zeros(len(flat) + 1, np.uint64)
    np.cumsum(BYTE_VALUES[flat] * powers(STEP, len(flat)), out=run[1:])
    unit = powers(INVERSE, len(flat) + 1)
    n, row = len(first) - 1, np.repeat(np.arange(len(first) - 1), np.diff(first))
    rows, hashes = [row], [mix((run[ends] - run[starts]) * unit[starts])]
    for size in STEMS:
        long = np.flatnonzero(ends - starts > size)
        at = starts[long]
        rows.append(row[long])
        hashes.append(mix((run[at + size] - run[at]) * unit[at] + np.uint64(size)))
    row, term = np.concatenate(rows), np.concatenate(hashes) >> np.uint64(64 - TERM_BITS)
    out, counts, edges = [], [], [np.zeros(1, np.int64)]
    for lo in range(0, max(n, 1), ROWS):
        own = slice(None) if n <= ROWS else (row >= lo) & (row < lo + ROWS)
        keys = np.sort((row[own] - lo).astype(np.uint64) << np.uint64(TERM_BITS) | term[own])
        lead = np.flatnonzero(np.append(True, keys[1:] != keys[:-1])) if len(keys) else np.zeros(0, np.int64)
        out.append(keys[lead] & np.uint64((1 << TERM_BITS) - 1))
        counts.append(np.diff(np.append(lead, len(keys))))
        edges.append(np.cumsum(np.bincount((keys[lead] >> np.uint64(TERM_BITS)).astype(np.int64), minlength=min(ROWS, n - lo))) + edges[-1][-1])
    return np.concatenate(out), np.concatenate(counts), np.concatenate(edges).astype(np.int64)


def examples(docs: DataFrame, labels: DataFrame, per_class: int) -> tuple[list, dict[int, int]]:
    """([(doc_id, text, label)] of the sample, number of labelled rows by label) from rows that aren't held out."""
    known = labels.where(F.col("toxic").isin(0, 1) & F.col("doc_id").isNotNull() & ~held_out()).groupBy("doc_id").agg(F.max("toxic").cast("int").alias("toxic"))
    counts = {r[0]: r[1] for r in known.groupBy("toxic").count().collect()}
    order = (F.xxhash64("doc_id"), F.col("doc_id"))
    ids = None
    for y in (0, 1):
        some = known.where(F.col("toxic") == y).orderBy(*order).limit(per_class)
        ids = some if ids is None else ids.unionByName(some)
    chosen = {r[0]: r[1] for r in ids.collect()}
    spark = docs.sparkSession
    side = F.broadcast(spark.createDataFrame(list(chosen.items()), "example_id long, example_label int"))
    rows = docs.select("doc_id", "text").join(side, F.col("doc_id") == F.col("example_id")).groupBy("example_id", "example_label").agg(F.min(F.coalesce("text", F.lit(""))).alias("text"))
    reduced = rows.select("example_id", "example_label", "text").mapInArrow(_reduce, "example_id long, example_label int, terms binary, tf binary")
    return [tuple(r) for r in reduced.orderBy("example_id").collect()], counts


def _reduce(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    schema = pa.schema([("example_id", pa.int64()), ("example_label", pa.int32()), ("terms", pa.binary()), ("tf", pa.binary())])
    for b in slices(batches, most=TEXT):
        hashes, count, first = of_rows(b.column(2))
        own = list(zip(first[:-1], first[1:], strict=True))
        yield batch(schema, b.column(0), b.column(1), [hashes[i:j].tobytes() for i, j in own], [count[i:j].astype(np.int32).tobytes() for i, j in own])


class Vocabulary:
    """Distinct hashes, found by their low bits."""

    LOW = np.uint64((1 << 20) - 1)

    def __init__(self, hashes: np.ndarray):
        low = hashes & self.LOW
        order = np.lexsort((hashes, low))
        self.hashes = hashes[order]
        self.first = np.searchsorted(low[order], np.arange(int(self.LOW) + 2, dtype=np.uint64)).astype(np.int32)

    def __len__(self) -> int:
        return len(self.hashes)

    def match(self, hashes: np.ndarray) -> np.ndarray:
        """The index of each hash, or -1."""
        low = (hashes & self.LOW).astype(np.int64)
        out, at, end = np.full(len(hashes), -1), self.first[low], self.first[low + 1]
        open_ = np.flatnonzero(at < end)
        while len(open_):
            same = self.hashes[at[open_]] == hashes[open_]
            out[open_[same]] = at[open_[same]]
            at[open_] += 1
            open_ = open_[~same]
            open_ = open_[at[open_] < end[open_]]
        return out


def bucket_of(hashes: np.ndarray) -> np.ndarray:
    return (hashes >> np.uint64(20)).astype(np.int64) % OTHERS


class Index:
    """Examples over all their terms, in blocks."""

    def __init__(self, rows: list, counts: dict[int, int], terms: int, k: int):
        self.k, self.most = k, terms
        y = np.array([r[1] for r in rows], np.int64)
        self.rate = counts.get(1, 0) / max(1, sum(counts.values()))
        self.vocabulary, self.ids = Vocabulary(np.zeros(0, np.uint64)), np.zeros(0, np.int64)
        self.trivial = not len(rows) or y.min() == y.max()
        if self.trivial:
            return
        own = [np.frombuffer(r[2], np.uint64) for r in rows]
        flat = np.concatenate(own)
        self.vocabulary = Vocabulary(np.unique(flat))
        self.term = self.vocabulary.match(flat).astype(np.int32)
        del flat
        self.example = np.repeat(np.arange(len(y), dtype=np.int32), [len(o) for o in own])
        self.tf = np.concatenate([np.frombuffer(r[3], np.int32) for r in rows])
        n1, n0 = y.sum(), (1 - y).sum()
        in1, in0 = (np.bincount(self.term[y[self.example] == c], minlength=len(self.vocabulary)) for c in (1, 0))
        h = lambda q: -(q * np.log(np.clip(q, 1e-12, 1)) + (1 - q) * np.log(np.clip(1 - q, 1e-12, 1)))
        self.gain = np.maximum(0.0, (n1 + n0) * h((in1 + in0) / (n1 + n0)) - n1 * h(in1 / n1) - n0 * h(in0 / n0))
        self.y, self.ids = y, np.array([r[0] for r in rows], np.int64)
        self.weight_of = np.array([counts.get(0, 0) / max(1, n0), counts.get(1, 0) / max(1, n1)])

    def finish(self, n_docs: int, frequency: np.ndarray, others: np.ndarray | None = None) -> None:
        """Weights from the document frequencies of the whole corpus, then blocks and calibration."""
        if self.trivial:
            return
        idf = lambda f: np.log((1 + n_docs) / (1 + f)) + 1
        self.idf, self.idf_others = idf(frequency) * (1 + self.gain), idf(np.zeros(OTHERS) if others is None else others)
        n, size = len(self.ids), len(self.vocabulary)
        weight = (1 + np.log(self.tf)) * self.idf[self.term]
        norm = np.sqrt(np.bincount(self.example, weight**2, n))
        weight /= norm[self.example]
        w, bare = self.weight_of[self.y], norm == 0
        self.without = float((w * self.y)[bare].sum() / w[bare].sum()) if bare.any() else self.rate
        # like examples side by side, so that the maxima of blocks are sharp
        lead = np.full(n, -1)
        last = np.lexsort((weight, self.example))
        lead[self.example[last]] = self.term[last]  # of the entries of an example the heaviest comes last
        order = np.lexsort((self.ids, lead))
        place = np.empty(n, np.int32)
        place[order] = np.arange(n)
        self.ids, self.label = self.ids[order], self.y[order]
        self.votes = self.weight_of[self.label]
        by_term = np.lexsort((place[self.example], self.term))
        self.place, self.weight = place[self.example][by_term], weight[by_term]
        term = self.term[by_term]
        del self.example, self.tf, self.term, self.gain, weight, last
        self.first = np.searchsorted(term, np.arange(size + 1))
        # the most frequent terms as rows over all examples, cut into blocks, with each block's largest weight
        self.blocks = -(-n // BLOCK)
        common = np.argsort(-np.diff(self.first), kind="stable")[: self.most]
        self.slot = np.full(size, -1, np.int32)
        self.slot[common] = np.arange(len(common))
        inside = self.slot[term] >= 0
        dense = np.zeros((len(common), self.blocks * BLOCK))
        dense[self.slot[term[inside]], self.place[inside]] = self.weight[inside]
        dense = dense.reshape(len(common), self.blocks, BLOCK)
        self.maxima, self.dense = dense.max(2), np.ascontiguousarray(dense.transpose(1, 0, 2))
        self.xs, self.ys = np.array([0.0, 1.0]), np.array([0.0, 1.0])
        if n > 1:
            by_example = np.argsort(self.place, kind="stable")
            edges = np.searchsorted(self.place[by_example], np.arange(n + 1))
            near = self.nearest(term[by_example], self.weight[by_example], edges, np.arange(n))
            share = np.array([self.vote(*x)[0] for x in near])
            self.xs, self.ys = monotone(share, self.label.astype(float), self.votes)

    @property
    def postings(self) -> list[np.ndarray]:
        """Of each term the examples (places) with it and their weights."""
        return [np.stack([self.place[a:b], self.weight[a:b]]) for a, b in zip(self.first[:-1], self.first[1:], strict=True)]

    def nearest(self, terms: np.ndarray, weights: np.ndarray, first: np.ndarray, skip: np.ndarray | None = None) -> list[tuple[np.ndarray, np.ndarray]]:
        """For each query (its terms lie from first[i] to first[i + 1]) the k nearest examples and their cosines, by cosine and then id; exact."""
        out, lo = [], 0
        while lo < len(first) - 1:
            hi = min(lo + QUERIES, max(lo + 1, int(np.searchsorted(first, first[lo] + AT_ONCE, "right")) - 1))
            own = slice(first[lo], first[hi])
            out += self._nearest(terms[own], weights[own], first[lo : hi + 1] - first[lo], None if skip is None else skip[lo:hi])
            lo = hi
        return out

    def _nearest(self, terms, weights, first, skip):
        n, width = len(first) - 1, self.blocks * BLOCK
        row, slot = np.repeat(np.arange(n), np.diff(first)), self.slot[terms]
        rare = slot < 0
        begin = self.first[terms[rare]]
        size = self.first[terms[rare] + 1] - begin
        at = np.repeat(begin - np.cumsum(size) + size, size) + np.arange(size.sum())
        score = np.bincount(np.repeat(row[rare] * width, size) + self.place[at], self.weight[at] * np.repeat(weights[rare], size), n * width).reshape(n, self.blocks, BLOCK)
        asked = np.zeros((n, len(self.maxima)))
        asked[row[~rare], slot[~rare]] = weights[~rare]
        bound = score.max(2) + asked @ self.maxima
        known = np.full((n, self.blocks, BLOCK), -1.0)
        # the blocks of the highest bounds first; then all whose bound reaches the k-th best of these
        turn = np.zeros(bound.shape, bool)
        np.put_along_axis(turn, np.argsort(-bound, axis=1, kind="stable")[:, :AHEAD], True, axis=1)
        for last in (False, True):
            for b in np.flatnonzero(turn.any(0)):
                some = np.flatnonzero(turn[:, b])
                known[some, b] = score[some, b] + asked[some] @ self.dense[b]
            flat = known.reshape(n, width)
            if skip is not None:
                flat[np.arange(n), skip] = -1.0
            least = np.partition(flat, -self.k, axis=1)[:, -self.k] if width >= self.k else np.full(n, -1.0)
            turn = ~turn & (bound >= np.maximum(least, 0)[:, None] - 1e-12) & (bound > 0)
        out = []
        for i, own in enumerate(flat):
            best = np.flatnonzero((own > 0) & (own >= least[i] - 1e-12))
            best = best[np.lexsort((self.ids[best], -np.round(own[best], 12)))[: self.k]]
            out.append((best, own[best]))
        return out

    def vote(self, best: np.ndarray, cosine: np.ndarray) -> tuple[float, list, list]:
        w = self.votes[best] / (1.05 - np.minimum(cosine, 1.0))
        total = w.sum()
        # one vote of the labels' own rate, so that far neighbours say less than near ones
        return (float(((w * self.label[best]).sum() + self.rate) / (total + 1)) if total else self.without), self.ids[best].tolist(), cosine.tolist()

    def score(self, terms: np.ndarray, counts: np.ndarray, first: np.ndarray) -> list[tuple[float, list, list]]:
        """For each row of term hashes (as of_rows gives them) the probability, the ids of the nearest examples and their cosines."""
        n = len(first) - 1
        if self.trivial:
            return [(self.rate, [], [])] * n
        at = self.vocabulary.match(terms)
        inside, row = at >= 0, np.repeat(np.arange(n), np.diff(first))
        weight = 1 + np.log(counts)
        weight[inside] *= self.idf[at[inside]]
        weight[~inside] *= self.idf_others[bucket_of(terms[~inside])]
        norm = np.sqrt(np.bincount(row, weight**2, n))
        edges = np.concatenate([[0], np.cumsum(np.bincount(row[inside], minlength=n))])
        near = self.nearest(at[inside], weight[inside] / norm[row[inside]], edges)
        voted = [self.vote(*x) for x in near]
        return [(float(np.interp(share, self.xs, self.ys)) if len(ids) else self.without, ids, cosine) for share, ids, cosine in voted]


def monotone(x: np.ndarray, y: np.ndarray, w: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Weighted isotonic regression by pooling, as the middles of the pools to interpolate between; each is drawn in by one example's weight."""
    pools: list[list[float]] = []
    for i in np.argsort(x, kind="stable"):
        pools.append([x[i], w[i] * x[i], w[i] * y[i], w[i]])
        while len(pools) > 1 and (pools[-2][2] / pools[-2][3] >= pools[-1][2] / pools[-1][3] or pools[-2][0] == pools[-1][0]):
            a = pools.pop()
            b = pools[-1]
            b[0], b[1], b[2], b[3] = a[0], b[1] + a[1], b[2] + a[2], b[3] + a[3]
    return np.array([p[1] / p[3] for p in pools]), np.maximum.accumulate(np.array([(p[2] + 0.5) / (p[3] + 1) for p in pools]))


def fit(docs: DataFrame, labels: DataFrame, per_class: int = PER_CLASS, terms: int = TERMS, k: int = NEIGHBOURS) -> Index:
    rows, counts = examples(docs, labels, per_class)
    index = Index(rows, counts, terms, k)

    vocabulary = index.vocabulary

    def frequencies(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        n, df = 0, np.zeros(len(vocabulary) + OTHERS, np.int64)
        for b in slices(batches, most=TEXT):
            hashes, _, first = of_rows(b.column(0))
            at = vocabulary.match(hashes)
            df[: len(vocabulary)] += np.bincount(at[at >= 0], minlength=len(vocabulary))
            other = at < 0
            row = np.repeat(np.arange(len(first) - 1), np.diff(first))[other]
            df[len(vocabulary) :] += np.bincount(np.unique(row * OTHERS + bucket_of(hashes[other])) % OTHERS, minlength=OTHERS)
            n += len(first) - 1
        some = np.flatnonzero(df)
        yield batch(pa.schema([("term", pa.int32()), ("n", pa.int64())]), np.concatenate([[-1], some]), np.concatenate([[n], df[some]]))

    if not index.trivial:
        counted = docs.select(F.coalesce(F.col("text"), F.lit("")).alias("text")).mapInArrow(frequencies, "term int, n long").groupBy("term").agg(F.sum("n").alias("n")).toArrow()
        term, count = counted.column("term").to_numpy(), counted.column("n").to_numpy()
        df = np.zeros(len(vocabulary) + OTHERS)
        df[term[term >= 0]] = count[term >= 0]
        index.finish(int(count[term < 0].sum()), df[: len(vocabulary)], df[len(vocabulary) :])
    give_back()
    return index


def score(docs: DataFrame, index: Index, keep: list[str] | None = None) -> DataFrame:
    """Each document's row, its score, and as evidence the nearest examples (doc_id) with their cosines."""
    frame = carried(docs, keep)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        schema = pa.schema([("row", pa.null()), ("score", pa.float64()), ("examples", pa.list_(pa.int64())), ("cosines", pa.list_(pa.float64()))])
        for b in slices(batches, most=TEXT):
            out = index.score(*of_rows(b.column(1)))
            yield batch(schema, b.column(0), *[[o[j] for o in out] for j in range(3)])

    out = frame.mapInArrow(run, with_row(frame, "score double", "examples array<long>", "cosines array<double>"))
    give_back()  # what the model and its pickled form took in the driver
    return out


def query(spark, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    out = score(docs, fit(docs, spark.read.parquet(f"{sf_dir}/labels.parquet")), ["doc_id"])
    return out.select("row.doc_id", F.coalesce(held_out("row.doc_id"), F.lit(False)).alias("held_out"), "score", (F.col("score") >= CUT).cast("int").alias("predicted"), "examples")


def remove_toxic(spark, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The documents whose score is below CUT."""
    return score(docs, fit(docs, spark.read.parquet(f"{sf_dir}/labels.parquet"))).where(F.col("score") < CUT).select("row.*")
