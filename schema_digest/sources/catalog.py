"""Catalogs: tables as lazy DataFrames, declared join edges, and categories of tables."""

from __future__ import annotations

from dataclasses import dataclass, field, replace

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


class UnknownColumn(ValueError):
    """An edge names a column that its table lacks."""


class EdgeTypeMismatch(ValueError):
    """The two ends of an edge have types that can't be compared."""


@dataclass(frozen=True)
class JoinEdge:
    """An undirected join of two tables on equal tuples of columns."""

    id: str
    r: str
    r_cols: tuple[str, ...]
    s: str
    s_cols: tuple[str, ...]


def edge(left: str, right: str) -> JoinEdge:
    """An edge from texts such as `orders.o_custkey`, several columns separated by commas."""
    (r, rc), (s, sc) = left.split("."), right.split(".")
    return JoinEdge(f"{r}.{rc}={s}.{sc}", r, tuple(rc.split(",")), s, tuple(sc.split(",")))


@dataclass(frozen=True)
class Catalog:
    """Tables, edges and categories; empty tables are found and dropped by `without_empty`."""

    tables: dict[str, DataFrame]
    edges: tuple[JoinEdge, ...]
    categories: dict[str, str] = field(default_factory=dict)
    dimension: str = "Dimension"
    dropped: tuple[str, ...] = ()
    derived: tuple[str, ...] = ()

    def stored(self) -> "Catalog":
        """The same catalog with its derived tables (aggregates and joins of others) written once to the shared folder."""
        import uuid

        from ..functions.shared import shared_folder

        out = dict(self.tables)
        for name in self.derived:
            spark = out[name].sparkSession
            path = f"{shared_folder(spark)}/catalog-{uuid.uuid4().hex}/{name}"
            out[name].write.parquet(path)
            out[name] = spark.read.schema(out[name].schema).parquet(path)
        return replace(self, tables=out)

    def restrict(self, names) -> "Catalog":
        keep = {n: t for n, t in self.tables.items() if n in set(names)}
        return replace(self, tables=keep, edges=tuple(e for e in self.edges if e.r in keep and e.s in keep))

    def without_empty(self) -> "Catalog":
        empty = tuple(sorted(n for n, t in self.tables.items() if t.isEmpty()))
        return replace(self.restrict(set(self.tables) - set(empty)), dropped=empty)

    def components(self) -> list[list[str]]:
        of = {n: n for n in self.tables}

        def root(n: str) -> str:
            while of[n] != n:
                n = of[n]
            return n

        for e in self.edges:
            a, b = sorted((root(e.r), root(e.s)))
            of[b] = a
        groups: dict[str, list[str]] = {}
        for n in sorted(self.tables):
            groups.setdefault(root(n), []).append(n)
        return sorted(groups.values())

    def validate(self) -> "Catalog":
        if not self.tables:
            raise ValueError("the catalog has no tables")
        numeric = ("tinyint", "smallint", "int", "bigint", "float", "double", "decimal")
        for e in self.edges:
            for t, cols in ((e.r, e.r_cols), (e.s, e.s_cols)):
                missing = [c for c in cols if t not in self.tables or c not in self.tables[t].columns]
                if missing:
                    raise UnknownColumn(f"{e.id}: {t} has no {missing}")
            for a, b in zip(e.r_cols, e.s_cols, strict=True):
                x, y = dict(self.tables[e.r].dtypes)[a], dict(self.tables[e.s].dtypes)[b]
                if x != y and not (x.startswith(numeric) and y.startswith(numeric)):
                    raise EdgeTypeMismatch(f"{e.id}: {x} and {y}")
        return self


def load(spark: SparkSession, path: str, fmt: str = "parquet", **options) -> DataFrame:
    """A table from any of Spark's sources; `table` reads a catalog table or view."""
    return spark.table(path) if fmt == "table" else spark.read.format(fmt).options(**options).load(path)


GIVEN = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
COMMERCE = "region nation customer supplier part orders lineitem events".split()
COMMERCE_EDGES = tuple(edge(a, b) for a, b in (
    ("nation.n_regionkey", "region.r_regionkey"), ("customer.c_nationkey", "nation.n_nationkey"), ("supplier.s_nationkey", "nation.n_nationkey"),
    ("orders.o_custkey", "customer.c_custkey"), ("lineitem.l_orderkey", "orders.o_orderkey"), ("lineitem.l_partkey", "part.p_partkey"),
    ("lineitem.l_suppkey", "supplier.s_suppkey"), ("events.user_id", "customer.c_custkey")))
DOCUMENT_EDGES = (edge("labels.doc_id", "documents.doc_id"), edge("embeddings.vec_id", "documents.doc_id"))
EXTENDED_EDGES = COMMERCE_EDGES + DOCUMENT_EDGES + tuple(edge(a, b) for a, b in (
    ("doc_benchmark.db_doc_id", "documents.doc_id"), ("doc_benchmark.db_item_id", "benchmark.item_id"), ("documents.source", "source_site.ss_source"),
    *((c, "code_type.ct_code") for c in ("pages.pg_lang", "documents.lang", "conversations.role", "orders.o_orderstatus", "orders.o_orderpriority", "lineitem.l_returnflag", "lineitem.l_linestatus", "customer.c_mktsegment", "part.p_type", "events.event_type")),
    ("shipment_history.sh_orderkey", "orders.o_orderkey"), ("shipment_history.sh_shipdate", "calendar.cal_day"), ("orders.o_orderdate", "calendar.cal_day"), ("lineitem.l_shipdate", "calendar.cal_day"),
    ("lineitem.l_partkey,l_suppkey", "partsupp.ps_partkey,ps_suppkey"), ("partsupp.ps_partkey", "part.p_partkey"), ("partsupp.ps_suppkey", "supplier.s_suppkey"), ("part.p_brand", "brand.b_brand"),
    ("account.ac_custkey", "customer.c_custkey"), ("event_user.eu_user_id", "customer.c_custkey"), ("events.user_id", "event_user.eu_user_id")))
CATEGORIES = {t: c for c, ts in {
    "Sales": "orders lineitem shipment_history", "Customer": "customer account events event_user", "Supply": "part supplier partsupp brand",
    "Content": "documents labels embeddings pages benchmark doc_benchmark conversations source_site", "Dimension": "region nation code_type calendar"}.items() for t in ts.split()}


def derived_partsupp(lineitem: DataFrame) -> DataFrame:
    return lineitem.groupBy(F.col("l_partkey").alias("ps_partkey"), F.col("l_suppkey").alias("ps_suppkey")).agg(F.count(F.lit(1)).alias("ps_lines"))


#: The most items of one or two words that `containing` compares with every text.
FEW = 1000


def given(spark: SparkSession, sf_dir: str, names) -> dict[str, DataFrame]:
    return {n: load(spark, f"{sf_dir}/{n}.parquet") for n in names}


def commerce(spark: SparkSession, sf_dir: str) -> Catalog:
    return Catalog(given(spark, sf_dir, COMMERCE), COMMERCE_EDGES, CATEGORIES)


def full(spark: SparkSession, sf_dir: str) -> Catalog:
    """The given tables as they are: several components."""
    return Catalog(given(spark, sf_dir, GIVEN), COMMERCE_EDGES + DOCUMENT_EDGES, CATEGORIES)


def containing(docs: DataFrame, items: DataFrame) -> DataFrame:
    """(doc_id, item_id) of each row of documents and each row of items whose text it contains.

    A word inside an item (neither its first nor its last, which may be parts of longer words) is a word of every text
    that contains it; the longest one is the key of an equi join, and only pairs that share it are compared in full.
    Items of fewer than three words have no such key; they are compared with every text, and must be few.
    Ids may repeat or be null: rows are told apart by a hash of id and text, and where two share it, the comparison in full
    holds for each; equal items go as one with their number.
    """
    inner = F.slice(F.split("item_text", " "), 2, F.size(F.split("item_text", " ")) - 2)
    items = items.select("item_id", F.col("text").alias("item_text")).where("item_text IS NOT NULL").groupBy("item_id", "item_text").agg(F.count(F.lit(1)).alias("times"))
    docs = docs.select("doc_id", "text", F.xxhash64("doc_id", "text").alias("row_key"))
    long = items.where(F.size(F.split("item_text", " ")) > 2)
    keyed = long.withColumn("word", F.array_max(F.transform(inner, lambda w: F.struct(F.length(w).alias("n"), w.alias("w"))))["w"])
    words = docs.select("row_key", F.explode(F.array_distinct(F.split("text", " "))).alias("word"))
    near = words.join(keyed, "word").select("row_key", "item_id", "item_text", "times").distinct()
    out = docs.join(near, "row_key").where("contains(text, item_text)").select("doc_id", "item_id", "times")
    short = items.where(F.size(F.split("item_text", " ")) <= 2)
    few = short.limit(FEW + 1).count()
    if few > FEW:
        raise ValueError(f"more than {FEW} items have fewer than three words")
    out = out.union(docs.crossJoin(F.broadcast(short)).where("contains(text, item_text)").select("doc_id", "item_id", "times")) if few else out
    return out.select("doc_id", "item_id", F.explode(F.sequence(F.lit(1), F.col("times").cast("int")))).select("doc_id", "item_id")


def extended(spark: SparkSession, sf_dir: str) -> Catalog:
    """The given tables with history, code, calendar and link tables derived from them, and one empty table."""
    t = given(spark, sf_dir, GIVEN)
    codes = [t["orders"].select("o_orderstatus"), t["lineitem"].select("l_returnflag"), t["lineitem"].select("l_linestatus"), t["orders"].select("o_orderpriority"), t["customer"].select("c_mktsegment"), t["part"].select("p_type"), t["events"].select("event_type"), t["documents"].select("lang"), t["conversations"].select("role")]
    code = None
    for c in codes:
        c = c.toDF("ct_code").distinct()
        code = c if code is None else code.union(c)
    links = containing(t["documents"], t["benchmark"])
    t |= {
        "pages": t["pages"].withColumns({"pg_lang": F.regexp_extract("url", r"://[^/]+/([a-z]+)/", 1), "pg_no": F.regexp_extract("url", r"://[^/]+/[a-z]+/([0-9]+)", 1)}),
        "shipment_history": t["lineitem"].select(F.col("l_orderkey").alias("sh_orderkey"), F.col("l_shipdate").alias("sh_shipdate")),
        "code_type": code.distinct(),
        "calendar": spark.sql("SELECT CAST(d AS TIMESTAMP_NTZ) cal_day, month(d) cal_month, year(d) cal_year FROM (SELECT explode(sequence(DATE'1970-01-01', DATE'2037-12-31')) d)"),
        "partsupp": derived_partsupp(t["lineitem"]),
        "brand": t["part"].groupBy(F.col("p_brand").alias("b_brand")).agg(F.count(F.lit(1)).alias("b_parts")),
        "account": t["customer"].select(F.col("c_custkey").alias("ac_custkey"), F.col("c_acctbal").alias("ac_acctbal"), F.col("c_mktsegment").alias("ac_segment")),
        "event_user": t["events"].groupBy(F.col("user_id").alias("eu_user_id")).agg(F.min("ts").alias("eu_first"), F.count(F.lit(1)).alias("eu_events")),
        "source_site": t["documents"].groupBy(F.col("source").alias("ss_source")).agg(F.count(F.lit(1)).alias("ss_docs")),
        "doc_benchmark": links.select(F.col("doc_id").alias("db_doc_id"), F.col("item_id").alias("db_item_id")),
        "order_backlog": t["orders"].where(F.lit(False)),
    }
    return Catalog(t, EXTENDED_EDGES, CATEGORIES, derived=("code_type", "calendar", "partsupp", "brand", "event_user", "source_site", "doc_benchmark"))
