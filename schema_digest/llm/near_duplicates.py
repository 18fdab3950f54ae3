"""Near duplicates by b-bit MinHash over word shingles, with every link confirmed on the full sets.

1. One pass makes each document's set of shingle hashes and keeps of it: its size, a 128-bit digest of the set, the
   keys of BANDS bands of ROWS full minima, and the low BITS bits of all MINIMA minima, packed as bit planes.
2. Documents with equal sets are one class, and only its smallest id goes on, so that a group of copies of any size
   costs one row.
3. Classes that share a band key with others link to the smallest of that bucket (a star, never all pairs). The
   similarity that the packed bits suggest, corrected for chance collisions, removes candidates SIGMAS standard
   deviations below the threshold; the rest are confirmed on their full sets. Components of these links follow.
4. Buckets whose members are still in different components are looked at whole: in blocks of BLOCK members, every pair
   of blocks in a task of its own, pairs of different components go through the same two tests. So no link between
   bucket mates is missed, although pairs within a component that is known already are never made.

With 32 bands of 4 rows, a pair at similarity 0.85 shares no band with probability 6e-11, one at 0.8 with 5e-8.

Defined cases: words are `[^\\x20\\x09-\\x0D]+` after lower-casing A-Z; a text of fewer words than a shingle is one
shingle; a null or empty text has an empty set and links with nothing; rows that share a doc_id are one document;
rows with a null doc_id stay as they are; ties go to the smaller id.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .components import components
from .frames import batch, checkpointed
from .kernels import LOWER, SPACE_WORDS, buffers, mix, slices, stream, window_hashes, windows_of_rows, word_hashes, words

WIDTH, NUMERATOR = 5, 85
#: The pipeline's stage has no contract of its own and takes 0.8; NUMERATOR is that of the query.
STAGE_NUMERATOR = 80
BANDS, ROWS, MINIMA, BITS, SIGMAS, BLOCK = 32, 4, 512, 2, 5.0, 1024
_TURN, _TIMES = stream(11, MINIMA), stream(12, MINIMA) | np.uint64(1)
_FOLD = stream(13, ROWS) | np.uint64(1)


def shingle_sets(column: pa.Array, width: int = WIDTH) -> tuple[np.ndarray, np.ndarray]:
    """(distinct shingle hashes, ascending within each row; first of each row and their number)."""
    flat, offsets = buffers(column)
    flat = LOWER[flat]
    starts, ends, first = words(flat, offsets, SPACE_WORDS)
    hashes = word_hashes(flat, starts, ends)
    at, row = windows_of_rows(first, width)
    own = window_hashes(hashes, width)[at] if len(at) else np.zeros(0, np.uint64)
    count = np.diff(first)
    edges = np.searchsorted(row, np.arange(len(count) + 1))
    parts = []
    for i, n in enumerate(count):
        if n >= width:
            s = np.sort(own[edges[i] : edges[i + 1]])
            keep = np.ones(len(s), bool)
            keep[1:] = s[1:] != s[:-1]
            parts.append(s[keep])
        else:
            parts.append(window_hashes(hashes[first[i] : first[i + 1]], n) + np.uint64(n) if n else own[:0])
    return np.concatenate(parts) if parts else own, np.concatenate([[0], np.cumsum([len(p) for p in parts])]).astype(np.int64)


def minima(values: np.ndarray, first: np.ndarray) -> np.ndarray:
    """The minima of each non-empty row under all MINIMA functions."""
    out = np.empty((len(first) - 1, len(_TURN)), np.uint64)
    for i, (turn, times) in enumerate(zip(_TURN, _TIMES, strict=True)):
        out[:, i] = np.minimum.reduceat((values ^ turn) * times, first[:-1])
    return out


def pack(low: np.ndarray) -> np.ndarray:
    """BITS planes of the low bits of each row's minima."""
    low = mix(low)
    return np.concatenate([np.packbits((low >> np.uint64(j) & np.uint64(1)).astype(np.uint8), axis=1) for j in range(BITS)], axis=1)


def similarity(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Estimated similarities of packed rows (broadcast), corrected for low bits that agree by chance."""
    size = len(_TURN) // 8
    differ = np.zeros(np.broadcast_shapes(a.shape, b.shape)[:-1] + (size,), np.uint8)
    for j in range(BITS):
        differ |= a[..., j * size : (j + 1) * size] ^ b[..., j * size : (j + 1) * size]
    equal = 1 - np.bitwise_count(np.ascontiguousarray(differ).view(np.uint64)).sum(-1, dtype=np.int64) / len(_TURN)
    chance = 0.5**BITS
    return (equal - chance) / (1 - chance)


def least_estimate(threshold: float) -> float:
    chance = 0.5**BITS
    p = chance + (1 - chance) * threshold
    return threshold - SIGMAS * float(np.sqrt(p * (1 - p) / len(_TURN))) / (1 - chance)


def sketch(docs: DataFrame, width: int = WIDTH) -> DataFrame:
    """doc_id, n_shingles, set_a, set_b (digest of the set), bits, bands; the last four null for an empty set."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        schema = pa.schema([("doc_id", pa.int64()), ("n_shingles", pa.int64()), ("set_a", pa.int64()), ("set_b", pa.int64()), ("bits", pa.binary()), ("bands", pa.list_(pa.int64()))])
        for b in slices(batches, most=1 << 20):
            values, first = shingle_sets(b.column(1), width)
            size = np.diff(first)
            some = np.flatnonzero(size)
            set_a, set_b, bits, bands = ([None] * len(size) for _ in range(4))
            if len(some):
                lead = np.append(first[:-1][some], len(values))
                low = minima(values, lead)
                one, two = np.add.reduceat(mix(values), lead[:-1]), np.add.reduceat(mix(values ^ _TURN[0]), lead[:-1])
                packed = pack(low)
                keys = mix((low[:, : BANDS * ROWS].reshape(len(some), BANDS, ROWS) * _FOLD).sum(2, dtype=np.uint64) + np.arange(BANDS, dtype=np.uint64)).view(np.int64)
                for j, i in enumerate(some):
                    set_a[i], set_b[i], bits[i], bands[i] = int(one[j].view(np.int64)), int(two[j].view(np.int64)), packed[j].tobytes(), keys[j]
            yield batch(schema, b.column(0).cast(pa.int64()), size, set_a, set_b, bits, bands)

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce(F.col("text").cast("string"), F.lit("")).alias("text")).mapInArrow(run, "doc_id long, n_shingles long, set_a long, set_b long, bits binary, bands array<long>")


def confirm(pairs: DataFrame, texts: DataFrame, numerator: int = NUMERATOR, width: int = WIDTH) -> DataFrame:
    """Those of the pairs (a, b) whose full sets have 100 * intersection >= numerator * union."""
    left, right = texts.select(F.col("doc_id").alias("a"), F.col("text").alias("text_a")), texts.select(F.col("doc_id").alias("b"), F.col("text").alias("text_b"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        schema = pa.schema([("a", pa.int64()), ("b", pa.int64())])
        for big in batches:
            sized = pa.RecordBatch.from_arrays([*big.columns, pa.array(np.add(*[np.diff(buffers(big.column(i))[1]) for i in (2, 3)]))], names=[*big.schema.names, "size"])
            at, total = 0, np.cumsum(sized.column(4).to_numpy())
            while at < len(total):
                to = max(at + 1, int(np.searchsorted(total, (total[at - 1] if at else 0) + (2 << 20), "right")))
                b = sized.slice(at, to - at)
                at = to
                ids = b.column(1).to_numpy()
                # hubs come in runs, as the join leaves them sorted: one set for each run
                lead = np.flatnonzero(np.concatenate([[True], ids[1:] != ids[:-1]]))
                hub = np.cumsum(np.concatenate([[True], ids[1:] != ids[:-1]])) - 1
                hub_text = b.column(3).take(pa.array(lead))
                same_text = not all(b.column(3)[i].as_py() == hub_text[h].as_py() for i, h in enumerate(hub)) if len(set(ids)) != len(ids) else False
                if same_text:  # rows that share a doc_id have texts of their own
                    lead, hub, hub_text = np.arange(len(ids)), np.arange(len(ids)), b.column(3)
                va, fa = shingle_sets(b.column(2), width)
                vb, fb = shingle_sets(hub_text, width)
                keep = np.zeros(len(ids), bool)
                for i, h in enumerate(hub):
                    x, y = va[fa[i] : fa[i + 1]], vb[fb[h] : fb[h + 1]]
                    if len(x) and len(y) and 100 * min(len(x), len(y)) >= numerator * max(len(x), len(y)):
                        place = np.minimum(np.searchsorted(y, x), len(y) - 1)
                        shared = int((y[place] == x).sum())
                        keep[i] = 100 * shared >= numerator * (len(x) + len(y) - shared)
                yield batch(schema, b.column(0).filter(pa.array(keep)), b.column(1).filter(pa.array(keep)))

    return pairs.join(left, "a").join(right, "b").select("a", "b", "text_a", "text_b").mapInArrow(run, "a long, b long").distinct()


def across(rows: DataFrame, threshold: float, block: int = BLOCK) -> DataFrame:
    """Candidates (a, b) among bucket mates (band, id, size, label, bits, bands) of different labels, from blocks of bounded size."""
    # sizes are counted before the shuffle and joined, which Spark can split where one bucket has many rows
    sizes = rows.groupBy("band").agg(F.ceil(F.count(F.lit(1)) / F.lit(block)).cast("int").alias("blocks"))
    dealt = rows.join(sizes, "band").withColumn("own", F.pmod(F.xxhash64("id"), F.col("blocks")).cast("int")).withColumn("other", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1)))
    dealt = dealt.select("band", F.least("own", "other").alias("i"), F.greatest("own", "other").alias("j"), (F.col("own") <= F.col("other")).alias("first"), (F.col("own") >= F.col("other")).alias("second"), "id", "size", "label", "bits", "bands")
    cut = least_estimate(threshold)

    def run(t: pa.Table) -> pa.Table:
        ids, size, label = (t.column(c).to_numpy() for c in ("id", "size", "label"))
        bits = np.frombuffer(b"".join(t.column("bits").to_pylist()), np.uint8).reshape(len(ids), -1)
        bands, here, same_block = np.array(t.column("bands").to_pylist(), np.int64), t.column("band")[0].as_py(), t.column("i")[0].as_py() == t.column("j")[0].as_py()
        one, two = np.flatnonzero(t.column("first").to_numpy()), np.flatnonzero(t.column("second").to_numpy())
        a, b = [], []
        for k in one:
            mate = two[(label[two] != label[k]) & (100 * np.minimum(size[two], size[k]) >= 100 * threshold * np.maximum(size[two], size[k]))]
            if same_block:  # each member meets each other from both sides here
                mate = mate[ids[mate] < ids[k]]
            if len(mate):
                mate = mate[similarity(bits[mate], bits[k]) >= cut]
                # a pair that shares several buckets is made in the first of them only
                mate = mate[bands[k][(bands[mate] == bands[k]).argmax(1)] == here]
                a.append(np.maximum(ids[mate], ids[k]))
                b.append(np.minimum(ids[mate], ids[k]))
        schema = pa.schema([("a", pa.int64()), ("b", pa.int64())])
        return pa.Table.from_batches([batch(schema, np.concatenate(a) if a else [], np.concatenate(b) if b else [])])

    return dealt.groupBy("band", "i", "j").applyInArrow(run, "a long, b long").distinct()


def classes(docs: DataFrame, numerator: int = NUMERATOR, width: int = WIDTH) -> DataFrame:
    """doc_id, n_shingles, component_id, kept, for each row of docs."""
    docs = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce(F.col("text").cast("string"), F.lit("")).alias("text"))
    own = checkpointed(sketch(docs, width))
    usable = own.where("n_shingles > 0 AND doc_id IS NOT NULL")
    key = ["n_shingles", "set_a", "set_b"]
    chosen = usable.groupBy(*key).agg(F.min("doc_id").alias("rep"))
    members = own.select("doc_id", *key).join(chosen, key, "left").select("doc_id", "n_shingles", F.coalesce("rep", "doc_id").alias("rep"))
    # one row of each class; equal sets have equal bits and bands
    rep = usable.groupBy(*key).agg(F.min("doc_id").alias("doc_id"), F.first("bits").alias("bits"), F.first("bands").alias("bands"))
    banded = rep.select(F.explode("bands").alias("band"), F.col("doc_id").alias("id"))
    heads = banded.groupBy("band").agg(F.min("id").alias("hub"), F.count(F.lit(1)).alias("n")).where("n > 1").select("band", "hub")
    shared = checkpointed(banded.join(heads, "band").select("band", "id", "hub"))
    # checkpointed as are the stars below: the driver holds the plan of a whole job, in which each use of them counts
    bits = checkpointed(rep.select(F.col("doc_id").alias("id"), F.col("n_shingles").alias("size"), "bits", "bands").join(shared.select("id").distinct(), "id", "left_semi"))
    texts = checkpointed(docs.join(shared.select(F.col("id").alias("doc_id")).distinct(), "doc_id", "left_semi"))
    threshold = numerator / 100
    cut = least_estimate(threshold)

    def close(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        schema = pa.schema([("a", pa.int64()), ("b", pa.int64())])
        for b in batches:
            left, right = (np.frombuffer(b"".join(b.column(c).to_pylist()), np.uint8).reshape(b.num_rows, -1) for c in (2, 3))
            keep = pa.array(similarity(left, right) >= cut if b.num_rows else np.zeros(0, bool))
            yield batch(schema, b.column(0).filter(keep), b.column(1).filter(keep))

    stars = checkpointed(shared.where("hub < id").select(F.col("id").alias("a"), F.col("hub").alias("b")).distinct())
    one, two = (bits.select(F.col("id").alias(c), F.col("size").alias(f"size_{c}"), F.col("bits").alias(f"bits_{c}")) for c in "ab")
    fits = 100 * F.least("size_a", "size_b") >= numerator * F.greatest("size_a", "size_b")
    near = stars.join(one, "a").join(two, "b").where(fits).select("a", "b", "bits_a", "bits_b").mapInArrow(close, "a long, b long")
    links = checkpointed(confirm(near, texts, numerator, width))
    label = components(links)

    # buckets that still hold several components
    known = shared.join(label.withColumnRenamed("node", "id"), "id", "left").select("band", "id", F.coalesce("component", "id").alias("label"))
    spread = known.groupBy("band").agg(F.min("label").alias("lo"), F.max("label").alias("hi"), F.count(F.lit(1)).alias("m")).where("lo < hi AND m > 2").select("band")
    mixed = known.join(spread, "band").select("band", "id", "label")
    rest = across(mixed.join(bits, "id").select("band", "id", "size", "label", "bits", "bands"), threshold).join(stars, ["a", "b"], "left_anti")
    rest = checkpointed(rest)
    if not rest.isEmpty():
        label = components(links.union(confirm(rest, texts, numerator, width)))
    out = members.join(label.withColumnRenamed("node", "rep"), "rep", "left").select("doc_id", "n_shingles", F.coalesce("component", "rep").alias("component_id"))
    return out.withColumn("kept", F.coalesce(F.col("doc_id") == F.col("component_id"), F.lit(True)))


def query(spark, sf_dir: str) -> DataFrame:
    return classes(spark.read.parquet(f"{sf_dir}/documents.parquet"))


def remove_near_duplicates(spark, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The documents that are the smallest of their component; of rows that share such an id all stay."""
    gone = classes(docs, STAGE_NUMERATOR).where("NOT kept").select(F.col("doc_id").alias("gone_id")).distinct()
    return docs.join(gone, docs["doc_id"] == gone["gone_id"], "left_anti")
