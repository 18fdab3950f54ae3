"""Connected components of a table of links, by contraction."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .frames import batch, checkpointed

#: So many links or fewer go to one task; this bounds its memory, and more of them are contracted first.
TAIL = 1 << 18


def smallest(a: np.ndarray, b: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(nodes, the smallest node reachable from each) of the links (a[i], b[i])."""
    nodes, place = np.unique(np.concatenate([a, b]), return_inverse=True)
    one, two, root = place[: len(a)], place[len(a) :], np.arange(len(nodes))
    while True:
        low, high = np.minimum(root[one], root[two]), np.maximum(root[one], root[two])
        open_ = low < high
        if not open_.any():
            return nodes, nodes[root]
        one, two = low[open_], high[open_]
        np.minimum.at(root, two, one)
        while (root[root] != root).any():
            root = root[root]


def _settled(df: DataFrame) -> DataFrame:
    """Checkpointed, and without Spark's estimate of its size, which each join multiplies until it overflows."""
    df = checkpointed(df)
    return DataFrame(df.sparkSession._jsparkSession.createDataFrame(df._jdf.toJavaRDD(), df._jdf.schema()), df.sparkSession)


def _in_one_task(left: DataFrame) -> DataFrame:
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own = [(b.column(0).to_numpy(), b.column(1).to_numpy()) for b in batches]
        if own:
            yield batch(pa.schema([("node", pa.int64()), ("component", pa.int64())]), *smallest(*(np.concatenate(x) for x in zip(*own, strict=True))))

    return left.coalesce(1).mapInArrow(run, "node long, component long")


def components(links: DataFrame, tail: int = TAIL) -> DataFrame:
    """(node, component): each node of the links (columns a and b) with the smallest node reachable from it.

    While there are more than `tail` links, a round points each node to its smallest neighbour or itself, follows the
    pointers to their ends, and replaces the links by those between the ends, without doubles and loops. An end that
    keeps a neighbour of another end has a smaller neighbour in the next round, so in two rounds at least half of the
    nodes go, whatever the length of paths. The links that are left go to one task. All tables are checkpointed, which
    cuts the lineage, keeps small the plans that the driver holds, and survives the loss of executors. Nothing but
    numbers of rows goes to the driver.
    """
    left = checkpointed(links.select(F.col("a").cast("long").alias("a"), F.col("b").cast("long").alias("b")).where("a <> b").distinct())
    found = None
    while left.count() > tail:
        both = left.union(left.select(F.col("b").alias("a"), F.col("a").alias("b")))
        point = _settled(both.groupBy(F.col("a").alias("node")).agg(F.least(F.col("node"), F.min("b")).alias("to")))
        while True:
            far = point.select(F.col("node").alias("to"), F.col("to").alias("next"))
            hopped = _settled(point.join(far, "to").select("node", F.col("next").alias("to"), (F.col("to") != F.col("next")).alias("moved")))
            point = hopped.select("node", "to")
            if hopped.where("moved").isEmpty():
                break
        hop = lambda c, p=point: p.select(F.col("node").alias(c), F.col("to").alias(f"{c}_to"))
        left = _settled(left.join(hop("a"), "a").join(hop("b"), "b").where("a_to <> b_to").select(F.col("a_to").alias("a"), F.col("b_to").alias("b")).distinct())
        ends = point.withColumnRenamed("to", "component")
        found = ends if found is None else _settled(_followed(found, ends))
    last = _in_one_task(left)
    return checkpointed(last) if found is None else _settled(_followed(found, checkpointed(last)))


def _followed(found: DataFrame, then: DataFrame) -> DataFrame:
    """`found` with each component replaced by that which `then` gives for it as a node, where it does."""
    step = then.select(F.col("node").alias("component"), F.col("component").alias("to"))
    return found.join(step, "component", "left").select("node", F.coalesce("to", "component").alias("component"))
