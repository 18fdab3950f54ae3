"""The collected statistics of a catalog: small arrays, one entry a table or an edge, on which the models work."""

from __future__ import annotations

from concurrent.futures import ThreadPoolExecutor
from dataclasses import dataclass

import numpy as np
from pyspark.sql import functions as F

from ..sources.catalog import Catalog
from . import profile


@dataclass
class Edge:
    id: str
    r: int
    s: int
    r_attr: str
    s_attr: str
    j: float
    q: tuple[float, float]
    n: tuple[float, float]
    h: tuple[float, float]
    joinable: tuple[float, float]

    @property
    def af(self) -> tuple[float, float]:
        return self.j / self.n[0], self.j / self.n[1]

    @property
    def strength(self) -> float:
        return (self.q[0] * self.q[1]) ** 2 / (self.n[0] * self.n[1] * self.j**2) if self.j else 0.0


@dataclass
class Graph:
    names: list[str]
    rows: np.ndarray
    columns: np.ndarray
    ic: np.ndarray
    edges: list[Edge]
    categories: dict[str, str]
    dropped: tuple[str, ...] = ()

    def index(self, name: str) -> int:
        return self.names.index(name)

    def degree(self) -> np.ndarray:
        return np.bincount([x for e in self.edges for x in (e.r, e.s)], minlength=len(self.names)).astype(float)

    def components(self) -> list[np.ndarray]:
        of = np.arange(len(self.names))
        for _ in range(len(self.names)):
            for e in self.edges:
                of[[e.r, e.s]] = min(of[e.r], of[e.s])
        return [np.flatnonzero(of == c) for c in np.unique(of)]


def measure(catalog: Catalog, method: str = "exact", nulls: str = "value") -> Graph:
    """Profiles the catalog with Spark and collects n tables and m edges, nothing that grows with the rows.

    Attributes and edges are two independent jobs, which run side by side; tables without rows show in the first and
    leave with their edges.
    """
    catalog = catalog.validate().stored()
    with ThreadPoolExecutor(2) as pool:
        attributes = pool.submit(lambda: profile.information_content(profile.entropies(catalog, method, nulls=nulls)).collect())
        joins = pool.submit(lambda: profile.edge_stats(catalog).withColumn("j", F.col("j").cast("double")).collect() if catalog.edges else [])
        content = {r["table"]: r for r in attributes.result() if r["n"]}
        stats = [r for r in joins.result() if r["r_table"] in content and r["s_table"] in content]
    names, edges = sorted(content), []
    for r in stats:
        edges.append(Edge(r["edge_id"], names.index(r["r_table"]), names.index(r["s_table"]), r["r_attr"], r["s_attr"], r["j"], (r["q_r"], r["q_s"]), (r["n_r"], r["n_s"]), (r["h_r"], r["h_s"]), (r["h_r_joinable"], r["h_s_joinable"])))
    return Graph(names, np.array([float(content[n]["n"]) for n in names]), np.array([float(len(catalog.tables[n].columns)) for n in names]), np.array([content[n]["ic"] for n in names]), edges, catalog.categories, tuple(sorted(set(catalog.tables) - set(names))))
