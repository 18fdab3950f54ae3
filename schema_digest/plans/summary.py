"""Summaries: any cell of importance x distance x clustering, and how they are shown."""

from __future__ import annotations

import json
from dataclasses import dataclass
from functools import reduce

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators import clustering, similarity
from ..operators.graph import Graph, measure
from ..operators.importance import importance
from ..sources.catalog import Catalog


@dataclass
class Summary:
    graph: Graph
    centers: list[int]
    of: np.ndarray
    score: np.ndarray
    distance: np.ndarray

    @property
    def labels(self) -> list[str]:
        return [self.graph.names[c] for c in self.centers]

    @property
    def assignment(self) -> dict[str, str]:
        return {n: self.graph.names[c] for n, c in zip(self.graph.names, self.of, strict=True)}

    def rows(self) -> list[tuple]:
        return [(self.centers.index(int(c)), self.graph.names[c], n, round(float(self.score[i]), 4), round(float(self.distance[c, i]), 6)) for i, (n, c) in enumerate(zip(self.graph.names, self.of, strict=True))]

    def to_df(self, spark: SparkSession) -> DataFrame:
        return spark.createDataFrame(self.rows(), "cluster_id int, center string, table string, score double, dist_to_center double")

    def links(self) -> list[tuple[str, str]]:
        """The joins between clusters, as pairs of their labels."""
        n = self.graph.names
        return sorted({tuple(sorted((n[self.of[e.r]], n[self.of[e.s]]))) for e in self.graph.edges if self.of[e.r] != self.of[e.s]})

    def render(self, fmt: str = "md") -> str:
        groups = {c: sorted(t for t, x in self.assignment.items() if x == c) for c in self.labels}
        if fmt == "json":
            return json.dumps({"clusters": groups, "links": self.links(), "dropped": list(self.graph.dropped)})
        if fmt == "dot":
            return "graph summary {\n" + "".join(f'  "{c}" [label="{c}\\n{", ".join(m)}"];\n' for c, m in groups.items()) + "".join(f'  "{a}" -- "{b}";\n' for a, b in self.links()) + "}\n"
        return "".join(f"- **{c}**: {', '.join(m)}\n" for c, m in groups.items())


def summarize_graph(g: Graph, importance_kind: str = "IE", distance: str = "strength", method: str = "kcenter", k: int = 3, direction: str | None = None) -> Summary:
    score = importance(g, importance_kind)
    if method == "dominance":
        cover = np.asarray(similarity.coverage(g))
        centers, of = clustering.dominance_summary(score, cover, k, g.names)
        return Summary(g, centers, of, score, 1 - np.minimum(cover / g.rows, 1))
    d = similarity.distance(g, distance)
    if method == "kmedian":
        return Summary(g, *clustering.k_median(score, d, k, g.names), score, d)
    direction = direction or ("to_center" if distance == "proximity" else "from_center")
    centers, of = clustering.weighted_k_center(score, d, k, g.names, direction)
    return Summary(g, centers, of, score, d if direction == "from_center" else d.T)


def summarize(catalog: Catalog, importance: str = "IE", distance: str = "strength", clustering: str = "kcenter", k: int = 3, direction: str | None = None) -> Summary:
    """A summary of k clusters of the catalog's tables, each labelled by one of them."""
    return summarize_graph(measure(catalog), importance, distance, clustering, k, direction)


def cluster_view(catalog: Catalog, summary: Summary, center: str, columns: int = 3) -> DataFrame:
    """The tables of a cluster joined around its center along their best paths (first columns of each)."""
    by_pair = {}
    for e in catalog.edges:
        by_pair[e.r, e.s], by_pair[e.s, e.r] = (e.r_cols, e.s_cols), (e.s_cols, e.r_cols)
    g = summary.graph
    out, have = catalog.tables[center], {center}
    for t in sorted(n for n, c in summary.assignment.items() if c == center):
        steps = similarity.path(g, g.index(center), g.index(t))
        for a, b in zip(steps, steps[1:], strict=False):
            if b not in have:
                have.add(b)
                left, right = by_pair[a, b]
                other = catalog.tables[b]
                out = out.join(other, [out[x] == other[y] for x, y in zip(left, right, strict=True)], "left")
    return out


def candidates(catalog: Catalog, min_match: float = 0.9, modulus: int = 1) -> DataFrame:
    """Proposed edges (a, b, containment): pairs of columns of different tables and one family of types, where at least
    `min_match` of the distinct values of a are values of b; never added by themselves.

    The distinct values of all columns lie in one table with a column tag, which is joined with itself on the value once. modulus > 1
    keeps the values of one residue of their hash, the same on both sides, so that the estimate has no bias.
    """
    parts = []
    for t, df in catalog.tables.items():
        for c, kind in df.dtypes:
            if kind in ("int", "bigint", "string") and c not in ("text", "html", "props"):
                parts.append(df.select(F.lit(t).alias("t"), F.lit(f"{t}.{c}").alias("c"), F.lit("string" if kind == "string" else "number").alias("f"), F.col(f"`{c}`").cast("string").alias("v")).where("v IS NOT NULL"))
    values = reduce(DataFrame.unionByName, parts).distinct()
    if modulus > 1:
        values = values.where(F.pmod(F.xxhash64("v"), F.lit(modulus)) == 0)
    # of each value the columns that have it: their number is that of the catalog's columns at most
    holders = values.groupBy("f", "v").agg(F.collect_list(F.struct("t", "c")).alias("own"))
    pairs = holders.select(F.explode("own").alias("x"), "own").select("x", F.explode("own").alias("y")).where("x.t <> y.t").groupBy(F.col("x.c").alias("a"), F.col("y.c").alias("b")).agg(F.count(F.lit(1)).alias("both"))
    size = values.groupBy(F.col("c").alias("a")).agg(F.count(F.lit(1)).alias("n"))
    return pairs.join(F.broadcast(size), "a").where(F.col("both") >= min_match * F.col("n")).select("a", "b", (F.col("both") / F.col("n")).alias("containment"))


def discover(catalog: Catalog, min_match: float = 0.9, modulus: int = 1) -> list[tuple[str, str, float]]:
    return sorted(tuple(r) for r in candidates(catalog, min_match, modulus).collect())
