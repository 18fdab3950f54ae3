"""Exact top-k search by inner product with elimination through a table of distances to pivots.

For a query q, a row x and a pivot p, |d(q,p) - d(x,p)| is at most d(q,x); the largest of these over all pivots bounds
d(q,x) from below, and 2 q.x = |q|^2 + |x|^2 - d(q,x)^2 turns that into an upper bound of the score. Candidates are
evaluated in falling order of the bound until the next bound lies below the k-th best score, which is exact, ties
included.

Plan: queries and rows are cut into blocks of bounded size by a hash; every query block meets every row block in a
task of its own, which returns at most k rows a query; the best k of those follow from one small window. The pivots
(at most PIVOTS rows of a bounded, documented sample of SAMPLE rows) go out with the tasks. They change only how much is skipped.

Defined cases: vectors that are null, empty, or hold null or non-finite components take no part; vectors of different
length are not compared; a query with fewer other rows than k gets them all; of rows that share a vec_id each counts,
but none of them is a candidate for a query of that id; scores are exact while they fit 63 bits.
"""

from __future__ import annotations

import math

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .frames import batch

PIVOTS, SAMPLE = 32, 2048
QUERY_BLOCK, ROW_BLOCK, STEP = 512, 8192, 64


def quantised(vectors: DataFrame, scale: int = 256) -> DataFrame:
    """vec_id and the integer vector v, of the rows that take part."""
    whole = F.col("embedding").isNotNull() & (F.size("embedding") > 0) & F.forall("embedding", lambda x: x.isNotNull() & ~F.isnan(x.cast("double")) & (F.abs(x.cast("double")) < float("inf")))
    return vectors.where(whole & F.col("vec_id").isNotNull()).select("vec_id", F.transform("embedding", lambda x: F.floor(x.cast("double") * float(scale))).alias("v"))


def pick_pivots(rows: DataFrame, n: int, sample: int) -> np.ndarray:
    """Farthest-first traversal over the sample; the rows whose ids have the smallest hashes."""
    vectors = [r[0] for r in rows.orderBy(F.xxhash64("vec_id"), "vec_id").select("v").limit(sample).collect()]
    vectors = [v for v in vectors if len(v) == len(vectors[0])]
    if not vectors:
        return np.zeros((0, 0))
    x = np.array(vectors, np.float64)
    far, chosen = np.full(len(x), np.inf), [0]
    for _ in range(min(n, len(x)) - 1):
        far = np.minimum(far, ((x - x[chosen[-1]]) ** 2).sum(1))
        chosen.append(int(far.argmax()))
    return x[chosen]


def distances(x: np.ndarray, pivots: np.ndarray) -> np.ndarray:
    return np.sqrt(np.maximum((x**2).sum(1)[:, None] + (pivots**2).sum(1) - 2 * x @ pivots.T, 0))


def search_block(q_ids, q, x_ids, x, pivots, k: int, step: int = STEP) -> tuple[list, list, list, int]:
    """(query ids, ids, scores) of the best k rows for each query of one block of rows, and how many were evaluated."""
    order = np.argsort(x_ids, kind="stable")
    x_ids, x = x_ids[order], x[order]
    big = float(max(np.abs(q).max(initial=0), 1)) * float(max(np.abs(x).max(initial=0), 1)) * q.shape[1] * 4 < 2**52
    qf, xf = q.astype(np.float64), x.astype(np.float64)
    same = pivots.shape[1:] == q.shape[1:] and big
    q2, x2 = (qf**2).sum(1), (xf**2).sum(1)
    dq, dx = (distances(qf, pivots), distances(xf, pivots)) if same else (np.zeros((len(q), 1)), np.zeros((len(x), 1)))
    slack = 1e-6 * (q2.max(initial=0) + x2.max(initial=0)) + 1
    out_q, out_x, out_s, evaluated = [], [], [], 0
    for i in range(len(q)):
        if same:
            least = np.abs(dx - dq[i]).max(1)
            bound = (q2[i] + x2 - least**2) / 2 + slack
        else:
            bound = np.full(len(x), np.inf)
        bound[x_ids == q_ids[i]] = -np.inf
        ahead = np.argsort(-bound, kind="stable")
        best_s, best_x, at, take = np.zeros(0, x.dtype), np.zeros(0, np.int64), 0, step
        while at < len(x):
            some = ahead[at : at + take]
            some = some[bound[some] > -np.inf]
            if not len(some) or (len(best_s) == k and bound[some[0]] < best_s[-1]):
                break
            scores = np.rint(xf[some] @ qf[i]).astype(np.int64) if big else x[some] @ q[i]
            evaluated += len(some)
            s, ids = np.concatenate([best_s, scores]), np.concatenate([best_x, x_ids[some]])
            keep = np.lexsort((ids, -s))[:k]
            best_s, best_x = s[keep], ids[keep]
            at += take
            take *= 2
        out_q += [int(q_ids[i])] * len(best_s)
        out_x += best_x.tolist()
        out_s += best_s.tolist()
    return out_q, out_x, out_s, evaluated


def top_k(vectors: DataFrame, is_query: Column, k: int = 5, scale: int = 256, pivots: int = PIVOTS, sample: int = SAMPLE, query_block: int = QUERY_BLOCK, row_block: int = ROW_BLOCK) -> DataFrame:
    """query_id, rank, vec_id, score: for each row that is a query its k best other rows."""
    rows = quantised(vectors, scale)
    table = pick_pivots(rows, pivots, sample)
    counts = rows.agg(F.count(F.lit(1)).alias("n"), F.count(F.when(is_query, 1)).alias("q")).first()
    q_blocks, x_blocks = max(1, math.ceil(counts["q"] / query_block)), max(1, math.ceil(counts["n"] / row_block))
    # a hash of id and vector deals out rows of one id too
    block = lambda n: F.pmod(F.xxhash64("vec_id", "v"), F.lit(n)).cast("int")
    queries = rows.where(is_query).select("vec_id", "v", block(q_blocks).alias("qb"), F.explode(F.sequence(F.lit(0), F.lit(x_blocks - 1))).alias("xb"))
    items = rows.select("vec_id", "v", F.explode(F.sequence(F.lit(0), F.lit(q_blocks - 1))).alias("qb"), block(x_blocks).alias("xb"))

    def meet(key, left: pa.Table, right: pa.Table) -> pa.Table:
        schema = pa.schema([("query_id", pa.int64()), ("vec_id", pa.int64()), ("score", pa.int64())])
        out: list[list] = [[], [], []]
        sides = []
        for t in (left, right):
            vectors = t.column("v").combine_chunks() if t.num_rows else None
            size = np.diff(vectors.offsets.to_numpy()) if vectors is not None else np.zeros(0, np.int64)
            flat = vectors.flatten().to_numpy() if vectors is not None else np.zeros(0, np.int64)
            starts = np.cumsum(size) - size
            ids = t.column("vec_id").to_numpy() if t.num_rows else np.zeros(0, np.int64)
            sides.append({int(d): (ids[size == d], flat[(starts[size == d][:, None] + np.arange(d))]) for d in np.unique(size)})
        for d, (q_ids, q) in sides[0].items():
            if d in sides[1]:
                found = search_block(q_ids, q, *sides[1][d], table, k)
                for column, more in zip(out, found[:3], strict=True):
                    column += more
        return pa.Table.from_batches([batch(schema, *out)])

    best = queries.groupBy("qb", "xb").cogroup(items.groupBy("qb", "xb")).applyInArrow(meet, "query_id long, vec_id long, score long")
    rank = F.row_number().over(Window.partitionBy("query_id").orderBy(F.desc("score"), "vec_id"))
    return best.withColumn("rank", rank).where(F.col("rank") <= k).select("query_id", "rank", "vec_id", "score")


def query(spark, sf_dir: str) -> DataFrame:
    return top_k(spark.read.parquet(f"{sf_dir}/embeddings.parquet"), F.col("vec_id") % 50 == 0)


SQL = """
WITH ok AS (
  SELECT vec_id, list_transform(embedding, lambda x: CAST(floor(256 * CAST(x AS DOUBLE)) AS BIGINT)) AS v FROM embeddings
  WHERE embedding IS NOT NULL AND len(embedding) > 0 AND vec_id IS NOT NULL
    AND len(list_filter(embedding, lambda x: x IS NULL OR isnan(x) OR isinf(x))) = 0),
scored AS (
  SELECT q.vec_id AS query_id, x.vec_id, CAST(list_dot_product(CAST(q.v AS DOUBLE[]), CAST(x.v AS DOUBLE[])) AS BIGINT) AS score
  FROM ok q JOIN ok x ON x.vec_id <> q.vec_id AND len(x.v) = len(q.v) WHERE q.vec_id % 50 = 0),
ranked AS (SELECT *, row_number() OVER (PARTITION BY query_id ORDER BY score DESC, vec_id) AS r FROM scored)
SELECT query_id, CAST(r AS INTEGER) AS rank, vec_id, score FROM ranked WHERE r <= 5
"""
