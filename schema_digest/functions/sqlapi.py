"""The engine from SQL: `SELECT * FROM schema_summary(3, 'IE', 'strength')` after `register_sql(spark, catalog)`."""

from __future__ import annotations

from pyspark.sql import SparkSession
from pyspark.sql import functions as F
from pyspark.sql.functions import udtf

from ..operators.graph import measure
from ..sources.catalog import Catalog


def path_strength(strengths) -> object:
    """The product of an array of edge strengths."""
    return F.aggregate(strengths, F.lit(1.0), lambda a, x: a * x)


def register_sql(spark: SparkSession, catalog: Catalog) -> None:
    graph = measure(catalog)

    class SchemaSummary:
        def eval(self, k: int, importance: str, distance: str):
            from ..plans.summary import summarize_graph

            yield from summarize_graph(graph, importance, distance, "kcenter", k).rows()

    spark.udtf.register("schema_summary", udtf(SchemaSummary, returnType="cluster_id int, center string, table string, score double, dist_to_center double"))
    spark.createDataFrame([(n, float(r), float(i)) for n, r, i in zip(graph.names, graph.rows, graph.ic, strict=True)], "table string, n double, ic double").createOrReplaceTempView("schema_content")
