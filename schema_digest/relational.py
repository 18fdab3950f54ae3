"""Relational operators that a reader of a summary needs next: each a query over the given tables with the SQL that it equals.

Joins on ranges, outer and null-safe joins, ranking and analytic windows with row and range frames, percentiles, top-k,
grouping sets, pivots, recursion, SQL with subqueries, lists, arrays, dates and the discovery of joins.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .operators import profile
from .plans import summary
from .sources import catalog as cat


def _t(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return cat.load(spark, f"{sf_dir}/{name}.parquet")


def range_pairs(left: DataFrame, right: DataFrame, on: str, within: int) -> DataFrame:
    """Rows of both sides (columns prefixed l_ and r_) whose `on` (a time) of the right lies at most `within` seconds after that of the left.

    The right side is dealt to buckets of `within` seconds and the left to its own bucket and the next, so the range join is
    an equi join on the bucket with a test of what is left; no side is broadcast or paired with all of the other.
    """
    bucket = lambda c: F.floor(F.unix_seconds(F.col(c).cast("timestamp")) / within)
    one = left.select(*[F.col(c).alias(f"l_{c}") for c in left.columns]).withColumn("bucket", F.explode(F.array(bucket(f"l_{on}"), bucket(f"l_{on}") + 1)))
    two = right.select(*[F.col(c).alias(f"r_{c}") for c in right.columns]).withColumn("bucket", bucket(f"r_{on}"))
    return one.join(two, "bucket").where((F.col(f"r_{on}") > F.col(f"l_{on}")) & (F.col(f"r_{on}") <= F.col(f"l_{on}") + F.expr(f"INTERVAL {within} SECONDS"))).drop("bucket")


def _range(spark, sf_dir):
    """Fanout of a theta edge: events of other users in the ten minutes after an event, and how many events have any."""
    e = _t(spark, sf_dir, "events").select("event_id", "user_id", "ts")
    near = range_pairs(e, e, "ts", 600).where("l_user_id <> r_user_id").groupBy("l_event_id").agg(F.count(F.lit(1)).alias("n"))
    return near.groupBy("n").agg(F.count(F.lit(1)).alias("events"))


def _top_customers(spark, sf_dir):
    w = Window.partitionBy("c_nationkey").orderBy(F.desc("c_acctbal"), "c_custkey")
    c = _t(spark, sf_dir, "customer").select("c_nationkey", "c_custkey", F.row_number().over(w).alias("rn"), F.dense_rank().over(w).alias("dr"), F.rank().over(w).alias("rk"))
    return c.where("rn <= 3")


def _quartiles(spark, sf_dir):
    w = Window.partitionBy("c_nationkey").orderBy("c_acctbal", "c_custkey")
    c = _t(spark, sf_dir, "customer").select("c_nationkey", "c_acctbal", F.ntile(4).over(w).alias("q"), F.percent_rank().over(w).alias("p"))
    return c.groupBy("c_nationkey", "q").agg(F.count(F.lit(1)).alias("n"), F.round(F.max("c_acctbal"), 4).alias("top"), F.round(F.max("p"), 6).alias("p"))


def _percentiles(spark, sf_dir):
    own = [F.round(F.percentile("c_acctbal", F.lit(q)), 4).alias(f"p{int(q * 100)}") for q in (0.25, 0.5, 0.9)]
    return _t(spark, sf_dir, "customer").groupBy("c_mktsegment").agg(*own, F.round(F.stddev_pop("c_acctbal"), 4).alias("sd"), F.round(F.avg("c_acctbal"), 4).alias("mean"), F.count_if(F.col("c_acctbal") < 0).alias("negative"))


def _gaps(spark, sf_dir):
    w = Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey")
    o = _t(spark, sf_dir, "orders").select("o_custkey", F.datediff("o_orderdate", F.lag("o_orderdate").over(w)).alias("gap"), F.first("o_orderkey").over(w).alias("first"), F.lead("o_orderkey").over(w).alias("next"))
    return o.groupBy("o_custkey").agg(F.max("gap").cast("long").alias("longest"), F.min("first").alias("first"), F.count("next").alias("followed"))


def _moving(spark, sf_dir):
    w = Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey")
    o = _t(spark, sf_dir, "orders").select("o_custkey", F.avg("o_totalprice").over(w.rowsBetween(-2, 0)).alias("m"), F.count(F.lit(1)).over(w.rowsBetween(Window.unboundedPreceding, 0)).alias("k"))
    return o.groupBy("o_custkey").agg(F.round(F.max("m"), 3).alias("best"), F.max("k").alias("orders"))


_TRAILING = """
SELECT event_type, max(n) AS most, sum(n) AS total FROM (
  SELECT event_type, count(*) OVER (PARTITION BY event_type ORDER BY {ts} RANGE BETWEEN INTERVAL 1 HOUR PRECEDING AND CURRENT ROW) AS n FROM {events})
GROUP BY event_type"""


def _trailing(spark, sf_dir):
    _t(spark, sf_dir, "events").createOrReplaceTempView("digest_events")
    return spark.sql(_TRAILING.format(ts="CAST(ts AS TIMESTAMP)", events="digest_events"))


def _top_orders(spark, sf_dir):
    return _t(spark, sf_dir, "orders").orderBy(F.desc("o_totalprice"), "o_orderkey").limit(10).select("o_orderkey", "o_totalprice")


def _rollup(spark, sf_dir):
    return _t(spark, sf_dir, "documents").rollup("lang", "source").agg(F.count(F.lit(1)).alias("n"), F.grouping_id().cast("long").alias("level"))


def _cube(spark, sf_dir):
    return _t(spark, sf_dir, "orders").cube("o_orderstatus", "o_orderpriority").agg(F.count(F.lit(1)).alias("n"), F.grouping("o_orderstatus").cast("long").alias("all_status"))


def _sets(spark, sf_dir):
    o = _t(spark, sf_dir, "lineitem")
    return o.groupingSets([[o["l_returnflag"]], [o["l_linestatus"]], []], "l_returnflag", "l_linestatus").agg(F.round(F.sum("l_quantity"), 2).alias("quantity"))


def _pivot(spark, sf_dir):
    return _t(spark, sf_dir, "orders").groupBy("o_orderpriority").pivot("o_orderstatus", ["F", "O", "P"]).agg(F.count(F.lit(1)))


def _unpivot(spark, sf_dir):
    wide = _t(spark, sf_dir, "labels").agg(F.sum("quality").alias("quality"), F.sum("toxic").alias("toxic"))
    return wide.unpivot([], ["quality", "toxic"], "label", "n")


def _lists(spark, sf_dir):
    n, r = _t(spark, sf_dir, "nation"), _t(spark, sf_dir, "region")
    return n.join(F.broadcast(r), n["n_regionkey"] == r["r_regionkey"]).groupBy("r_name").agg(F.array_join(F.sort_array(F.collect_list("n_name")), ",").alias("members"), F.size(F.collect_set("n_name")).cast("long").alias("n"))


def _outer(spark, sf_dir):
    o = _t(spark, sf_dir, "orders").groupBy(F.col("o_custkey").alias("k")).agg(F.count(F.lit(1)).alias("orders"))
    e = _t(spark, sf_dir, "events").groupBy(F.col("user_id").alias("k")).agg(F.count(F.lit(1)).alias("events"))
    side = F.when(F.col("orders").isNull(), "events").when(F.col("events").isNull(), "orders").otherwise("both").alias("side")
    return o.join(e, "k", "full").select(side, F.coalesce("orders", "events").alias("x")).groupBy("side").agg(F.count(F.lit(1)).alias("n"), F.sum("x").alias("total"))


def _null_safe(spark, sf_dir):
    o = _t(spark, sf_dir, "orders").select(F.nullif("o_orderstatus", F.lit("P")).alias("a")).distinct()
    l = _t(spark, sf_dir, "lineitem").select(F.nullif("l_linestatus", F.lit("F")).alias("b")).distinct()  # noqa: E741
    return o.join(l, F.col("a").eqNullSafe(F.col("b"))).select("a", "b")


def _dates(spark, sf_dir):
    d = F.col("o_orderdate")
    return _t(spark, sf_dir, "orders").groupBy(F.year(d).cast("long").alias("year"), F.quarter(d).cast("long").alias("quarter")).agg(F.count(F.lit(1)).alias("n"), F.max(F.dayofyear(d)).cast("long").alias("last_day"))


def _norms(spark, sf_dir):
    square = F.aggregate(F.transform("embedding", lambda x: x.cast("double") * x.cast("double")), F.lit(0.0).cast("double"), lambda a, x: a + x)
    return _t(spark, sf_dir, "embeddings").select("vec_id", F.round(F.sqrt(square), 4).alias("norm"), F.size(F.filter("embedding", lambda x: x > 0)).cast("long").alias("positive"))


_EDGE_ROWS = ", ".join(f"('{a}', '{b}')" for e in cat.COMMERCE_EDGES for a, b in ((e.r, e.s), (e.s, e.r)))
_RECURSION = """
WITH RECURSIVE edge(a, b) AS (SELECT * FROM (VALUES {rows}) v(a, b)),
walk(src, dst, seen, steps) AS (
  SELECT a, b, {array}, 1 FROM edge
  UNION ALL SELECT w.src, e.b, {append}, w.steps + 1 FROM walk w JOIN edge e ON w.dst = e.a WHERE NOT {has})
SELECT src, dst, count(*) AS paths, CAST(min(steps) AS INTEGER) AS nearest, CAST(max(steps) AS INTEGER) AS farthest FROM walk GROUP BY src, dst"""


def _recursion(spark, sf_dir):
    """All cycle-free join paths of the catalog by a recursive query."""
    return spark.sql(_RECURSION.format(rows=_EDGE_ROWS, array="array(a, b)", append="array_append(w.seen, e.b)", has="array_contains(w.seen, e.b)"))


_SUBQUERIES = """
SELECT (SELECT count(*) FROM {orders}) AS n_r, (SELECT count(*) FROM {customer}) AS n_s,
  (SELECT count(*) FROM {orders} o WHERE EXISTS (SELECT 1 FROM {customer} c WHERE c.c_custkey = o.o_custkey)) AS q_r,
  (SELECT count(*) FROM {customer} WHERE c_custkey IN (SELECT o_custkey FROM {orders})) AS q_s,
  (SELECT count(*) FROM {customer} c WHERE c_acctbal > (SELECT avg(c_acctbal) FROM {customer} d WHERE d.c_nationkey = c.c_nationkey)) AS above"""


def _subqueries(spark, sf_dir):
    for t in ("orders", "customer"):
        _t(spark, sf_dir, t).createOrReplaceTempView(f"digest_{t}")
    return spark.sql(_SUBQUERIES.format(orders="digest_orders", customer="digest_customer"))


def _last_order(spark, sf_dir):
    """As-of join by a lateral subquery: each customer's last order and its price."""
    o = _t(spark, sf_dir, "orders")
    return o.groupBy("o_custkey").agg(F.max_by(F.struct("o_orderkey", "o_totalprice"), F.struct("o_orderdate", "o_orderkey")).alias("x")).select("o_custkey", "x.o_orderkey", "x.o_totalprice")


def _likeness(spark, sf_dir):
    """Columns of different tables whose names, without the prefix, are at most two edits apart."""
    c = cat.commerce(spark, sf_dir)
    own = spark.createDataFrame([(t, x, x.partition("_")[2] or x) for t, df in c.tables.items() for x in df.columns], "t string, c string, name string")
    a, b = (own.select(*[F.col(x).alias(f"{x}{i}") for x in own.columns]) for i in "12")
    return a.join(b, F.col("t1") < F.col("t2")).where(F.levenshtein("name1", "name2") <= 2).select(F.concat("t1", F.lit("."), "c1").alias("a"), F.concat("t2", F.lit("."), "c2").alias("b"), F.levenshtein("name1", "name2").cast("long").alias("edits"))


def _discover(spark, sf_dir):
    return summary.candidates(cat.commerce(spark, sf_dir)).select("a", "b", F.round("containment", 6).alias("containment"))


_FAMILY = {t: {c: "string" if c in "r_name n_name c_name c_mktsegment s_name p_name p_brand p_type o_orderstatus o_orderpriority l_returnflag l_linestatus event_type".split() else "number" for c in cols.split()} for t, cols in {
    "region": "r_regionkey r_name", "nation": "n_nationkey n_name n_regionkey", "customer": "c_custkey c_name c_nationkey c_mktsegment", "supplier": "s_suppkey s_name s_nationkey", "part": "p_partkey p_name p_brand p_type p_size",
    "orders": "o_orderkey o_custkey o_orderstatus o_orderpriority", "lineitem": "l_orderkey l_partkey l_suppkey l_linenumber l_returnflag l_linestatus", "events": "event_id user_id event_type"}.items()}
_VALUES = " UNION ALL ".join(f"SELECT DISTINCT '{t}' AS t, '{t}.{c}' AS c, '{f}' AS f, CAST({c} AS VARCHAR) AS v FROM {t} WHERE {c} IS NOT NULL" for t, own in _FAMILY.items() for c, f in own.items())
_DISCOVER = f"""
WITH vals AS ({_VALUES}), size AS (SELECT c, count(*) AS n FROM vals GROUP BY c)
SELECT x.c AS a, y.c AS b, round(count(*) / CAST(any_value(n) AS DOUBLE), 6) AS containment FROM vals x JOIN vals y ON x.v = y.v AND x.f = y.f AND x.t <> y.t JOIN size ON size.c = x.c
GROUP BY x.c, y.c HAVING count(*) >= 0.9 * any_value(n)"""
_NAMES = ", ".join(f"('{t}', '{c}', '{c.partition('_')[2] or c}')" for t, cs in {
    "region": "r_regionkey r_name", "nation": "n_nationkey n_name n_regionkey", "customer": "c_custkey c_name c_nationkey c_acctbal c_mktsegment", "supplier": "s_suppkey s_name s_nationkey s_acctbal",
    "part": "p_partkey p_name p_brand p_type p_size p_retailprice", "orders": "o_orderkey o_custkey o_orderstatus o_totalprice o_orderdate o_orderpriority",
    "lineitem": "l_orderkey l_partkey l_suppkey l_linenumber l_quantity l_extendedprice l_discount l_tax l_returnflag l_linestatus l_shipdate", "events": "event_id ts user_id event_type value props"}.items() for c in cs.split())


def _view(spark, sf_dir):
    """The tables of the flagship summary's first cluster joined around its center: rows and columns of the view."""
    c = cat.commerce(spark, sf_dir).restrict(("orders", "customer", "nation", "region"))
    s = summary.summarize(c, k=1)
    view = summary.cluster_view(c, s, s.labels[0])
    return view.agg(F.count(F.lit(1)).alias("n"), F.count_distinct("c_custkey").alias("customers"), F.count_distinct("r_name").alias("regions"))


def _approximate(spark, sf_dir):
    """Sketched against exact numbers of distinct values: whether they differ by at most 15 parts in 100."""
    l = _t(spark, sf_dir, "lineitem")  # noqa: E741
    return profile.union(l.agg(F.count_distinct(c).alias("exact"), (F.abs(F.approx_count_distinct(c, 0.02) - F.count_distinct(c)) <= 0.15 * F.count_distinct(c)).alias("close")).select(F.lit(c).alias("attr"), "exact", "close") for c in ("l_orderkey", "l_partkey", "l_suppkey"))


#: name: (query, SQL)
QUERIES = {
    "range_events_near": (_range, "SELECT n, count(*) AS events FROM (SELECT a.event_id, count(*) AS n FROM events a JOIN events b ON b.ts > a.ts AND b.ts <= a.ts + INTERVAL 600 SECOND AND b.user_id <> a.user_id GROUP BY a.event_id) GROUP BY n"),
    "window_top_customers": (_top_customers, "SELECT c_nationkey, c_custkey, CAST(row_number() OVER w AS INTEGER) AS rn, CAST(dense_rank() OVER w AS INTEGER) AS dr, CAST(rank() OVER w AS INTEGER) AS rk FROM customer WINDOW w AS (PARTITION BY c_nationkey ORDER BY c_acctbal DESC, c_custkey) QUALIFY rn <= 3"),
    "window_quartiles": (_quartiles, "SELECT c_nationkey, q, count(*) AS n, round(max(c_acctbal), 4) AS top, round(max(p), 6) AS p FROM (SELECT c_nationkey, c_acctbal, CAST(ntile(4) OVER w AS INTEGER) AS q, percent_rank() OVER w AS p FROM customer WINDOW w AS (PARTITION BY c_nationkey ORDER BY c_acctbal, c_custkey)) GROUP BY c_nationkey, q"),
    "segment_percentiles": (_percentiles, "SELECT c_mktsegment, round(quantile_cont(c_acctbal, 0.25), 4) AS p25, round(quantile_cont(c_acctbal, 0.5), 4) AS p50, round(quantile_cont(c_acctbal, 0.9), 4) AS p90, round(stddev_pop(c_acctbal), 4) AS sd, round(avg(c_acctbal), 4) AS mean, count(*) FILTER (c_acctbal < 0) AS negative FROM customer GROUP BY c_mktsegment"),
    "window_order_gaps": (_gaps, "SELECT o_custkey, CAST(max(gap) AS BIGINT) AS longest, min(first) AS first, count(next) AS followed FROM (SELECT o_custkey, date_diff('day', lag(o_orderdate) OVER w, o_orderdate) AS gap, first_value(o_orderkey) OVER w AS first, lead(o_orderkey) OVER w AS next FROM orders WINDOW w AS (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey)) GROUP BY o_custkey"),
    "window_row_frames": (_moving, "SELECT o_custkey, round(max(m), 3) AS best, max(k) AS orders FROM (SELECT o_custkey, avg(o_totalprice) OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey ROWS BETWEEN 2 PRECEDING AND CURRENT ROW) AS m, count(*) OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW) AS k FROM orders) GROUP BY o_custkey"),
    "window_range_frames": (_trailing, "SELECT event_type, most, CAST(total AS BIGINT) AS total FROM (" + _TRAILING.format(ts="ts", events="events") + ")"),
    "top_orders": (_top_orders, "SELECT o_orderkey, o_totalprice FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 10"),
    "rollup_documents": (_rollup, "SELECT lang, source, count(*) AS n, CAST(grouping(lang, source) AS BIGINT) AS level FROM documents GROUP BY ROLLUP (lang, source)"),
    "cube_orders": (_cube, "SELECT o_orderstatus, o_orderpriority, count(*) AS n, CAST(grouping(o_orderstatus) AS BIGINT) AS all_status FROM orders GROUP BY CUBE (o_orderstatus, o_orderpriority)"),
    "grouping_sets_lineitem": (_sets, "SELECT l_returnflag, l_linestatus, round(sum(l_quantity), 2) AS quantity FROM lineitem GROUP BY GROUPING SETS ((l_returnflag), (l_linestatus), ())"),
    "pivot_status": (_pivot, "SELECT o_orderpriority, nullif(count(*) FILTER (o_orderstatus = 'F'), 0) AS \"F\", nullif(count(*) FILTER (o_orderstatus = 'O'), 0) AS \"O\", nullif(count(*) FILTER (o_orderstatus = 'P'), 0) AS \"P\" FROM orders GROUP BY o_orderpriority"),
    "unpivot_labels": (_unpivot, "SELECT 'quality' AS label, CAST(sum(quality) AS BIGINT) AS n FROM labels UNION ALL SELECT 'toxic', CAST(sum(toxic) AS BIGINT) FROM labels"),
    "list_members": (_lists, "SELECT r_name, string_agg(n_name, ',' ORDER BY n_name) AS members, count(DISTINCT n_name) AS n FROM nation JOIN region ON n_regionkey = r_regionkey GROUP BY r_name"),
    "full_outer_sides": (_outer, "SELECT side, count(*) AS n, CAST(sum(x) AS BIGINT) AS total FROM (SELECT CASE WHEN o.n IS NULL THEN 'events' WHEN e.n IS NULL THEN 'orders' ELSE 'both' END AS side, coalesce(o.n, e.n) AS x FROM (SELECT o_custkey AS k, count(*) AS n FROM orders GROUP BY 1) o FULL JOIN (SELECT user_id AS k, count(*) AS n FROM events GROUP BY 1) e USING (k)) GROUP BY side"),
    "null_safe_join": (_null_safe, "SELECT a, b FROM (SELECT DISTINCT nullif(o_orderstatus, 'P') AS a FROM orders) JOIN (SELECT DISTINCT nullif(l_linestatus, 'F') AS b FROM lineitem) ON a IS NOT DISTINCT FROM b"),
    "date_quarters": (_dates, "SELECT year(o_orderdate) AS year, quarter(o_orderdate) AS quarter, count(*) AS n, max(dayofyear(o_orderdate)) AS last_day FROM orders GROUP BY 1, 2"),
    "array_norms": (_norms, "SELECT vec_id, round(sqrt(list_sum(list_transform(embedding, lambda x: CAST(x AS DOUBLE) * CAST(x AS DOUBLE)))), 4) AS norm, CAST(len(list_filter(embedding, lambda x: x > 0)) AS BIGINT) AS positive FROM embeddings"),
    "recursive_paths": (_recursion, _RECURSION.format(rows=_EDGE_ROWS, array="[a, b]", append="list_append(w.seen, e.b)", has="list_contains(w.seen, e.b)")),
    "sql_edge_statistics": (_subqueries, _SUBQUERIES.format(orders="orders", customer="customer")),
    "last_order": (_last_order, "SELECT o_custkey, o_orderkey, o_totalprice FROM orders QUALIFY row_number() OVER (PARTITION BY o_custkey ORDER BY o_orderdate DESC, o_orderkey DESC) = 1"),
    "name_likeness": (_likeness, f"SELECT x.t || '.' || x.c AS a, y.t || '.' || y.c AS b, levenshtein(x.name, y.name) AS edits FROM (VALUES {_NAMES}) x(t, c, name) JOIN (VALUES {_NAMES}) y(t, c, name) ON x.t < y.t AND levenshtein(x.name, y.name) <= 2"),
    "discover_candidates": (_discover, _DISCOVER),
    "cluster_view": (_view, "SELECT count(*) AS n, count(DISTINCT c_custkey) AS customers, count(DISTINCT r_name) AS regions FROM orders LEFT JOIN customer ON c_custkey = o_custkey LEFT JOIN nation ON n_nationkey = c_nationkey LEFT JOIN region ON r_regionkey = n_regionkey"),
    "approximate_distinct": (_approximate, " UNION ALL ".join(f"SELECT '{c}' AS attr, count(DISTINCT {c}) AS exact, true AS close FROM lineitem" for c in ("l_orderkey", "l_partkey", "l_suppkey"))),
}
