"""The registered queries: every method, baseline, measure and experiment over the given tables."""

from __future__ import annotations

import warnings

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import oracles, relational
from .operators import clustering, importance, metrics, profile, similarity
from .operators.graph import Edge, Graph, measure
from .plans import summary
from .sources import catalog as cat

_GRAPHS: dict[tuple, Graph] = {}
#: The directory that two-instance experiments compare the given one with, here and in their SQL.
SECOND = "/root/testdata/sf0.001"


def _version(spark: SparkSession, sf_dir: str) -> tuple:
    """Size and time of change of each table, through Spark's own file system, so that changed data is measured anew."""
    jvm, out = spark._jvm, []
    for t in cat.GIVEN:
        path = jvm.org.apache.hadoop.fs.Path(f"{sf_dir}/{t}.parquet")
        fs = path.getFileSystem(spark._jsc.hadoopConfiguration())
        if fs.exists(path):
            out.append((t, fs.getContentSummary(path).getLength(), fs.getFileStatus(path).getModificationTime()))
    return tuple(out)


def graph(spark: SparkSession, sf_dir: str, which: str = "commerce") -> Graph:
    """The measured catalog; profiles are taken once a session and version of the tables, as all models are projections of them."""
    key = (spark.sparkContext.applicationId, sf_dir, which, _version(spark, sf_dir))
    if key not in _GRAPHS:
        _GRAPHS[key] = measure(getattr(cat, which)(spark, sf_dir))
    return _GRAPHS[key]


def _pairs(spark, g: Graph, m, name: str, digits: int = 6, keep=lambda v: True) -> DataFrame:
    rows = [(a, b, round(float(m[i, j]), digits)) for i, a in enumerate(g.names) for j, b in enumerate(g.names) if keep(round(float(m[i, j]), digits))]
    return spark.createDataFrame(rows, f"src string, dst string, {name} double")


def _scores(spark, g: Graph, score, ranked: bool = True) -> DataFrame:
    rank = importance.ranks(g, score)
    rows = [(n, round(float(s), 4), rank[n]) for n, s in zip(g.names, score, strict=True)]
    return spark.createDataFrame(rows, "table string, score double, rank int") if ranked else spark.createDataFrame([r[:2] for r in rows], "table string, score double")


def _commerce(f):
    return lambda spark, sf_dir: f(spark, graph(spark, sf_dir))


def _edges(c: cat.Catalog, keep: bool) -> DataFrame:
    return profile.union(profile.matched(c, e, x, keep).agg(F.count(F.lit(1)).alias("n")).select(F.lit(e.id).alias("edge_id"), F.lit(x).alias("side"), "n") for e in c.edges for x in "rs")


def _measures(spark, sf_dir) -> DataFrame:
    m = profile.edge_measures(profile.edge_stats(cat.commerce(spark, sf_dir)))
    return m.select("edge_id", "j", *[F.round(f"{a}_{x}", 6).alias(f"{a}_{x}") for x in "rs" for a in ("af", "f", "maf")], "kind", F.round("strength", 9).alias("strength"))


def _rowjoin(spark, sf_dir) -> DataFrame:
    """The same numbers by really joining rows: slow, an independent check."""
    c = cat.commerce(spark, sf_dir)
    out = []
    for e in c.edges:
        r, s = c.tables[e.r].select(F.col(e.r_cols[0]).alias("a")), c.tables[e.s].select(F.col(e.s_cols[0]).alias("b"))
        n = lambda d, x: d.agg(F.count(F.lit(1)).alias(x))
        one = n(r.join(s, r["a"] == s["b"]), "j").crossJoin(n(profile.matched(c, e, "r"), "q_r")).crossJoin(n(profile.matched(c, e, "s"), "q_s"))
        out.append(one.select(F.lit(e.id).alias("edge_id"), "j", "q_r", "q_s"))
    return profile.union(out)


def _ie_vs_ic(spark, g: Graph, top: int = 5) -> DataFrame:
    """Ranks under both scores, with the values that the walks start from and end in."""
    ie, ic = importance.entropy_importance(g), importance.cardinality_importance(g)
    a, b = importance.ranks(g, ie), importance.ranks(g, ic)
    rows = [(n, a[n], b[n], round(float(g.ic[i]), 4), float(g.rows[i]), round(float(ie[i]), 4), round(float(ic[i]), 4)) for i, n in enumerate(g.names) if a[n] <= top or b[n] <= top]
    return spark.createDataFrame(rows, "table string, rank_ie int, rank_ic int, start_ie double, start_ic double, score_ie double, score_ic double")


def _models_top5(spark, sf_dir) -> DataFrame:
    g = graph(spark, sf_dir, "extended")
    rows = []
    for m in importance.MODELS:
        s = importance.entropy_importance(g, m)
        rows += [(m, r, n, round(float(s[g.index(n)]), 4)) for n, r in importance.ranks(g, s).items() if r <= 5]
    return spark.createDataFrame(rows, "model string, rank int, table string, score double")


def _local_edit(spark, sf_dir) -> DataFrame:
    """Ranks before and after the days that nothing uses leave `calendar`."""
    c = cat.extended(spark, sf_dir)
    days = c.tables["calendar"]
    for e in c.edges:
        if e.s == "calendar":
            some = profile.matched(c, e, "s").select("cal_day")
            used = some if days is c.tables["calendar"] else used.union(some)
            days = None
    edited = cat.replace(c, tables=c.tables | {"calendar": c.tables["calendar"].join(used.distinct(), "cal_day", "left_semi")})
    before, after = graph(spark, sf_dir, "extended"), measure(edited)
    rows = []
    for m in ("VE", "VJE"):
        x, y = importance.entropy_importance(before, m), importance.entropy_importance(after, m)
        p, q = importance.ranks(before, x), importance.ranks(after, y)
        rows += [(m, n, p[n], q[n], metrics.rank_shift(p, q, n), round(float(x[before.index(n)]), 4), round(float(y[after.index(n)]), 4)) for n in before.names if p[n] <= 7 or q[n] <= 7 or n == "calendar"]
    return spark.createDataFrame(rows, "model string, table string, rank_before int, rank_after int, move int, score_before double, score_after double")


def _instances(spark, sf_dir) -> tuple[Graph, Graph]:
    return graph(spark, sf_dir, "extended"), graph(spark, SECOND, "extended")


def _two_instances(spark, sf_dir) -> DataFrame:
    """One model on two instances of the database: which tables stay in the top seven, and how far they move."""
    rows = []
    here, there = _instances(spark, sf_dir)
    for kind in ("IE", "IC"):
        a, b = importance.ranks(here, importance.importance(here, kind)), importance.ranks(there, importance.importance(there, kind))
        shared = metrics.rank_stability(a, b, 7)
        rows += [(kind, n, a[n], b[n], metrics.rank_shift(a, b, n), shared) for n in here.names if n in b and (a[n] <= 7 or b[n] <= 7)]
    return spark.createDataFrame(rows, "importance string, table string, rank_here int, rank_there int, move int, shared_top int")


def _accuracy_rows(g: Graph, q: int) -> list[tuple]:
    rows = []
    for k in oracles.KINDS:
        d = similarity.distance(g, k)
        (a, sd), (b, _) = metrics.distance_accuracy(g, d, q), metrics.distance_accuracy(g, d, q, True)
        rows.append((k, round(a, 6), round(b, 6), round(sd, 6)))
    return rows


def _accuracy_instances(spark, sf_dir) -> DataFrame:
    rows = [(n, q, *r) for n, g in zip(("here", "there"), _instances(spark, sf_dir), strict=True) for q in (3, 5) for r in _accuracy_rows(g, q)]
    return spark.createDataFrame(rows, "instance string, q int, distance string, acc_all double, acc_no_dimension double, sd double")


def _summary_instances(spark, sf_dir) -> DataFrame:
    """Accuracy of the summaries of both instances."""
    rows = [(n, score, kind, k, round(metrics.summary_accuracy(g, summary.summarize_graph(g, score, kind, k=k).of), 6)) for n, g in zip(("here", "there"), _instances(spark, sf_dir), strict=True) for score in ("IE", "IC") for kind in oracles.KINDS for k in (3, 4)]
    return spark.createDataFrame(rows, "instance string, importance string, distance string, k int, acc double")


def _quality(spark, sf_dir) -> DataFrame:
    """Balance of the clusters, categories that own a center, and the sum of coverages, by distance and k."""
    g = graph(spark, sf_dir, "extended")
    cover, rows = np.asarray(similarity.coverage(g)), []
    for kind in oracles.KINDS:
        for k in (3, 5):
            s = summary.summarize_graph(g, "IE", kind, k=k)
            largest, alone = metrics.balance(s.of)
            rows.append((kind, k, round(largest, 6), alone, metrics.label_coverage(g, s.centers), round(clustering.total_coverage(cover, s.of), 2)))
    return spark.createDataFrame(rows, "distance string, k int, largest double, singletons int, categories int, total_coverage double")


def _log(spark, g: Graph) -> DataFrame:
    """Agreement of both scores with a log that names each table as often as it has rows."""
    frequency = dict(zip(g.names, g.rows, strict=True))
    rows = [(k, round(metrics.log_agreement({n: round(float(x), 4) for n, x in zip(g.names, importance.importance(g, k), strict=True)}, frequency), 6)) for k in ("IE", "IC")]
    return spark.createDataFrame(rows, "importance string, agreement double")


def _small_joins(spark, sf_dir) -> DataFrame:
    """Four small joins: one-to-one; all of one side matched; two keys shared; both."""
    nine, rows = [1] * 4 + [2] * 3 + [3] * 2, None
    for name, r, t in (("a", [1, 2, 3], [1, 2, 3]), ("b", nine, [1, 2, 3]), ("c", [1, 2, 3], [2, 3, 4]), ("d", nine, [1, 2, 3, 8, 9])):
        frame = lambda v, c: spark.createDataFrame([(x,) for x in v], f"{c} int")
        c = cat.Catalog({"R": frame(r, "a"), "S": frame(t, "b")}, (cat.JoinEdge("e", "R", ("a",), "S", ("b",)),))
        one = profile.edge_measures(profile.edge_stats(c)).select(F.lit(name).alias("name"), *[F.round(f"{m}_{x}", 6).alias(f"{m}_{x}") for x in "rs" for m in ("af", "f", "maf")], F.round("strength", 9).alias("strength"))
        rows = one if rows is None else rows.unionByName(one)
    return rows


def _triangle(spark, sf_dir) -> DataFrame:
    """The matrix of a catalog cut down to three tables that join each other."""
    t = cat.given(spark, sf_dir, ("lineitem", "part"))
    t["partsupp"] = cat.derived_partsupp(t["lineitem"])
    c = cat.Catalog(t, cat.EXTENDED_EDGES[:0] + tuple(e for e in cat.EXTENDED_EDGES if e.r in t and e.s in t)).restrict(("lineitem", "part", "partsupp"))
    g = measure(c)
    return _pairs(spark, g, importance.transfer_matrix(g), "p", keep=lambda v: v > 0)


def _naive_rows(spark, sf_dir) -> DataFrame:
    """What each row of the naive model adds up to: more than 1 in some, which is why it is refused."""
    g = graph(spark, sf_dir, "extended")
    total = np.zeros(len(g.names))
    for e in g.edges:
        for i, t in enumerate((e.r, e.s)):
            total[t] += e.h[i] / g.ic[t]
    return spark.createDataFrame([(n, round(float(x), 6)) for n, x in zip(g.names, total, strict=True) if x], "table string, total double")


def _explored(spark, sf_dir) -> DataFrame:
    """Paths that affinity and coverage look at, by the longest allowed, and whether that cut any."""
    g, rows = graph(spark, sf_dir, "extended"), []
    for n in (3, 7, 22):
        with warnings.catch_warnings():
            warnings.simplefilter("ignore", similarity.PathLimit)
            m = similarity.affinity(g, max_len=n)
        rows.append((n, m.explored, m.truncated))
    return spark.createDataFrame(rows, "max_len int, explored long, truncated boolean")


def _steps(spark, g: Graph) -> DataFrame:
    """Steps and residual of the power iteration, from the models' own start."""
    rows = []
    for m in (*importance.MODELS, "FANOUT"):
        p = importance.transfer_matrix(g, m)
        _, steps, gap = importance.stationary(importance.lazy(p) if m == "FANOUT" else p, g.rows if m == "FANOUT" else g.ic, "power", eps=1e-6)
        rows.append((m, steps, gap))
    return spark.createDataFrame(rows, "model string, steps int, residual double")


def _closure(spark, g: Graph) -> DataFrame:
    pairs = [(a, b, max([e.strength for e in g.edges if {e.r, e.s} == {i, j}], default=0.0) if i != j else 1.0) for i, a in enumerate(g.names) for j, b in enumerate(g.names)]
    return similarity.closure_frame(spark.createDataFrame(pairs, "src string, dst string, sim double"), len(g.names)).select("src", "dst", F.round("sim", 6).alias("sim"))


def _squared(spark, g: Graph) -> DataFrame:
    """The walk on a DataFrame: squarings of the matrix, then the start vector through it."""
    p = importance.transfer_matrix(g)
    frame = spark.createDataFrame([(a, b, float(p[i, j])) for i, a in enumerate(g.names) for j, b in enumerate(g.names) if p[i, j]], "src string, dst string, p double")
    start = spark.createDataFrame([(n, float(x)) for n, x in zip(g.names, g.ic, strict=True)], "src string, ic double")
    return importance.squared_frame(frame, 12).join(start, "src").groupBy(F.col("dst").alias("table")).agg(F.round(F.sum(F.col("ic") * F.col("p")), 4).alias("score"))


def _stats(spark, sf_dir) -> DataFrame:
    m = profile.edge_stats(cat.extended(spark, sf_dir).stored())
    out = m.join(profile.edge_measures(m).select("edge_id", "strength"), "edge_id")
    return out.where("n_r > 0 AND n_s > 0").select("edge_id", F.col("j").cast("double").alias("j"), *[F.col(c).cast("double").alias(c) for c in ("q_r", "q_s", "n_r", "n_s")], F.round("strength", 9).alias("strength"))


def _unique(spark, sf_dir) -> DataFrame:
    """Entropies taken from hints that a column is unique, and whether the hints hold."""
    hints = (("orders", "o_orderkey"), ("customer", "c_custkey"))
    t = {n: cat.load(spark, f"{sf_dir}/{n}.parquet").select(c) for n, c in hints}
    out = profile.entropies(cat.Catalog(t, ()), unique=[f"{n}.{c}" for n, c in hints])
    held = profile.union(t[n].agg((F.count(F.lit(1)) == F.count_distinct(c)).alias("holds")).select(F.lit(n).alias("table"), "holds") for n, c in hints)
    return out.join(held, "table").select("table", "attr", "n", F.round("entropy", 6).alias("h"), "holds")


def _stability(spark, sf_dir) -> DataFrame:
    """Agreement of the models' top sevens on one instance; ranks to compare over instances."""
    g = graph(spark, sf_dir, "extended")
    ranks = {m: importance.ranks(g, importance.importance(g, m)) for m in ("IE", "IC", "CE", "VJE", "CJE")}
    return spark.createDataFrame([(a, b, metrics.rank_stability(ranks[a], ranks[b], 7)) for a in ranks for b in ranks], "a string, b string, shared int")


def _distance_accuracy(q: int):
    return lambda spark, sf_dir: spark.createDataFrame(_accuracy_rows(graph(spark, sf_dir, "extended"), q), "distance string, acc_all double, acc_no_dimension double, sd double")


def _extended(f):
    return lambda spark, sf_dir: f(spark, graph(spark, sf_dir, "extended"))


def _nearest(kind: str, over=_commerce):
    def run(spark, g: Graph) -> DataFrame:
        d = similarity.distance(g, kind)
        i = g.index("customer")
        return spark.createDataFrame([(g.names[j], round(float(d[i, j]), 6), r) for j, r in similarity.nearest(d, 5)[i]], "neighbour string, dist double, rank int")

    return over(run)


def _audit(kind: str, over=_commerce):
    def run(spark, g: Graph) -> DataFrame:
        a = similarity.metric_audit(similarity.distance(g, kind))
        return spark.createDataFrame([(round(a["triangle"], 6), round(a["asymmetry"], 6))], "triangle double, asymmetry double")

    return over(run)


def _kcenter(kind: str, k: int, **how):
    def run(spark, g: Graph) -> DataFrame:
        s = summary.summarize_graph(g, "IE", kind, k=k, **how)
        return spark.createDataFrame(list(s.assignment.items()), "table string, center string")

    return _commerce(run)


def _compare(spark, sf_dir) -> DataFrame:
    """Every importance, distance and k, with size, hits and accuracy of each cluster and of the summary."""
    g = graph(spark, sf_dir, "extended")
    rows = []
    matrices = {kind: similarity.distance(g, kind) for kind in oracles.KINDS}
    for score in ("IE", "IC"):
        weight = importance.importance(g, score)
        for kind, d in matrices.items():
            for k in (2, 3, 4, 5):
                found = clustering.weighted_k_center(weight, d, k, g.names, "to_center" if kind == "proximity" else "from_center")
                rows += [(score, kind, k, c, n, m, round(m / n, 6)) for c, n, m in metrics.cluster_accuracy(g, *found)]
    df = spark.createDataFrame(rows, "importance string, distance string, k int, center string, n int, m int, acc double")
    total = df.groupBy("importance", "distance", "k").agg(F.sum("n").cast("int").alias("n"), F.sum("m").cast("int").alias("m")).select("importance", "distance", "k", F.lit("(all)").alias("center"), "n", "m", F.round(F.col("m") / F.col("n"), 6).alias("acc"))
    return df.unionByName(total)


def _dominance(spark, sf_dir) -> DataFrame:
    g = graph(spark, sf_dir, "extended")
    rows = []
    for k in range(1, 7):
        for method, kind in (("dominance", "coverage"), ("kcenter", "coverage")):
            s = summary.summarize_graph(g, "IC", kind, method, k)
            rows.append((method, k, len(s.centers), ",".join(s.labels), round(metrics.summary_accuracy(g, s.of), 6)))
    return spark.createDataFrame(rows, "method string, k int, clusters int, centers string, acc double")


def _dominance_pairs(spark, sf_dir) -> DataFrame:
    g = graph(spark, sf_dir, "extended")
    c = np.asarray(similarity.coverage(g))
    rows = [(a, b) for i, a in enumerate(g.names) for j, b in enumerate(g.names) if i != j and clustering.dominates(c, i, j)]
    return spark.createDataFrame(rows, "table string, dominated string")


def _direction(spark, sf_dir) -> DataFrame:
    g = graph(spark, sf_dir, "extended")
    rows = []
    for kind in ("coverage", "proximity"):
        for way in ("from_center", "to_center"):
            s = summary.summarize_graph(g, "IE", kind, k=3, direction=way)
            rows += [(kind, way, c, n, m, round(m / n, 6)) for c, n, m in metrics.cluster_accuracy(g, s.centers, s.of)]
    return spark.createDataFrame(rows, "distance string, direction string, center string, n int, m int, acc double")


def _optimum(spark, g: Graph, k: int = 3) -> DataFrame:
    score, d = importance.entropy_importance(g), similarity.distance(g)
    _, of = clustering.weighted_k_center(score, d, k, g.names)
    return spark.createDataFrame([(round(clustering.optimal_k_center(score, d, k)[1], 4), round(clustering.weighted_radius(score, d, of), 4), round(clustering.approx_bound(score), 6))], "optimum double, greedy double, bound double")


def _suggest(spark, sf_dir) -> DataFrame:
    g = graph(spark, sf_dir, "extended")
    k, sizes = clustering.suggest_k(importance.entropy_importance(g), similarity.distance(g), 10, g.names)
    return spark.createDataFrame([(i + 1, s, i + 1 == k) for i, s in enumerate(sizes)], "k int, new_cluster_size int, suggested boolean")


def _artifacts(spark, sf_dir) -> DataFrame:
    g = graph(spark, sf_dir, "extended")
    return spark.createDataFrame([(a, b, round(x, 4)) for a, b, x in metrics.coverage_artifacts(g, similarity.coverage(g))], "src string, dst string, ratio double")


def random_graph(n: int, seed: int = 1) -> Graph:
    """A sparse connected join graph with seeded statistics and no rows."""
    r = np.random.default_rng(seed)
    rows = np.exp(r.uniform(2, 14, n)).round()
    edges = []
    for i in range(1, n):
        for j in {int(r.integers(i)), *([int(r.integers(i))] if i % 3 == 0 else [])}:
            f = float(r.uniform(0.2, 1))
            q = (rows[i] * f, min(rows[j], rows[i]) * f)
            edges.append(Edge(f"{i}-{j}", i, j, f"fk{j}", "key", q[0], q, (rows[i], rows[j]), (float(np.log2(max(2, q[1]))),) * 2, (float(np.log2(max(2, q[1]))),) * 2))
    return Graph([f"t{i:05d}" for i in range(n)], rows, np.full(n, 5.0), np.log2(rows) + r.uniform(5, 60, n), edges, {})


def _scaling(spark, sf_dir, seconds: float = 3.0) -> DataFrame:
    """Milliseconds a pair of strength, proximity and coverage, and of a whole summary, by the number of tables.

    A summary asks for distances from its centers only, and goes to 2,048 tables. Coverage looks at all simple paths, whose
    number grows without a useful bound; where it doesn't end within `seconds`, its row says that it was cut and how many paths it had seen.
    """
    rows = []
    for n in (32, 64, 128, 256, 512, 1024, 2048):
        g = random_graph(n)
        if n <= 256:
            rows += [(n, what, metrics.timed(lambda f=f, g=g: f(g))[1] * 1000 / n**2, n * n) for what, f in (("strength", similarity.strength), ("proximity", similarity.proximity))]
        score = importance.naive(g, "content")
        rows.append((n, "summary_total", metrics.timed(lambda g=g, score=score: clustering.lazy_k_center(score, lambda c, g=g: 1 - similarity.strengths_from(g, c)[0], 8, g.names))[1] * 1000, 8 * n))
    for n in (8, 16, 24, 32, 48, 64):
        g = random_graph(n)
        with warnings.catch_warnings():
            warnings.simplefilter("ignore", similarity.PathLimit)
            found, took = metrics.timed(lambda g=g: similarity.coverage(g, seconds=seconds))
        rows.append((n, "coverage, cut" if found.truncated else "coverage", took * 1000 / n**2, found.explored))
        if found.truncated:
            break
    return spark.createDataFrame(rows, "tables int, what string, ms double, steps long")


def _value_sample(spark, sf_dir) -> DataFrame:
    t = cat.load(spark, f"{sf_dir}/lineitem.parquet")
    rows = []
    for c in ("l_extendedprice", "l_orderkey"):
        exact, guess = (profile.attribute(t, "lineitem", (c,), modulus=m).select("entropy") for m in (1, 16))
        rows.append(exact.crossJoin(guess.withColumnRenamed("entropy", "estimate")).select(F.lit(c).alias("attr"), F.round("entropy", 4).alias("exact"), F.round("estimate", 4).alias("estimate")))
    return profile.union(rows)


def _asof(spark, sf_dir) -> DataFrame:
    e, o = (cat.load(spark, f"{sf_dir}/{t}.parquet") for t in ("events", "orders"))
    return e.join(o, (o["o_custkey"] == e["user_id"]) & (o["o_orderdate"] <= e["ts"])).groupBy("event_id").agg(F.max("o_orderdate").alias("last_order"))


def _sessions(spark, sf_dir) -> DataFrame:
    e = cat.load(spark, f"{sf_dir}/events.parquet").withColumn("ts", F.col("ts").cast("timestamp"))
    return e.groupBy("user_id", F.session_window("ts", "30 minutes")).agg(F.count(F.lit(1)).alias("n")).groupBy("user_id").agg(F.count(F.lit(1)).alias("sessions"))


def _hourly(spark, sf_dir) -> DataFrame:
    e = cat.load(spark, f"{sf_dir}/events.parquet")
    counts = e.groupBy(F.date_trunc("hour", "ts").cast("timestamp_ntz").alias("hour"), "event_type").agg(F.count(F.lit(1)).alias("c"))
    return counts.groupBy("hour").agg(F.round(profile.entropy_of_counts(F.col("c")), 6).alias("h"))


def _codes(how: str):
    def run(spark, sf_dir) -> DataFrame:
        o, l = (cat.load(spark, f"{sf_dir}/{t}.parquet") for t in ("orders", "lineitem"))  # noqa: E741
        a, b = o.select(F.col("o_orderstatus").alias("code")), l.select(F.col("l_linestatus").alias("code"))
        if how == "union":
            return a.union(b).union(l.select("l_returnflag")).distinct()
        return a.intersect(b) if how == "overlap" else a.subtract(b)

    return run


def _json(spark, sf_dir) -> DataFrame:
    e = cat.load(spark, f"{sf_dir}/events.parquet").select(F.get_json_object("props", "$.k").alias("k"))
    return profile.attribute(e, "events", ("k",)).select(F.round("entropy", 6).alias("h"))


def summary_flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The method of choice: entropy importance, strength distance, weighted k-center, three clusters."""
    return summary.summarize_graph(graph(spark, sf_dir), "IE", "strength", k=3).to_df(spark)


def queries() -> dict:
    c = cat.commerce
    out = {
        "summary_flagship": summary_flagship,
        "table_cardinality": lambda s, d: profile.cardinalities(c(s, d)),
        "column_entropy": lambda s, d: profile.entropies(c(s, d)).select("table", "attr", F.round("entropy", 6).alias("h")),
        "joint_entropy_partsupp": lambda s, d: profile.joint_entropy(cat.load(s, f"{d}/lineitem.parquet"), ("l_partkey", "l_suppkey")).select(F.round("entropy", 6).alias("h")),
        "information_content": lambda s, d: profile.information_content(profile.entropies(c(s, d))).select("table", F.round("ic", 4).alias("ic")),
        "edge_measures": _measures,
        "edge_measures_rowjoin": _rowjoin,
        "tuple_fanout_orders": lambda s, d: profile.tuple_fanout(c(s, d), c(s, d).edges[3], "s").groupBy("fanout").agg(F.count(F.lit(1)).alias("n")),
        "joinable_entropy": lambda s, d: profile.edge_stats(c(s, d)).select("edge_id", F.round("h_r_joinable", 6).alias("h_r"), F.round("h_s_joinable", 6).alias("h_s")),
        "importance_cardinality": _commerce(lambda s, g: _scores(s, g, importance.cardinality_importance(g))),
        "importance_content_only": _commerce(lambda s, g: _scores(s, g, g.ic, False)),
        **{f"importance_naive_{f}": _commerce(lambda s, g, f=f: _scores(s, g, importance.naive(g, f), False)) for f in ("rows", "columns", "degree")},
        "ie_vs_ic_top5": _commerce(_ie_vs_ic),
        "importance_models_top5": _models_top5,
        "importance_local_edit": _local_edit,
        "importance_stability_top": _stability,
        "edge_strength": lambda s, d: profile.edge_measures(profile.edge_stats(c(s, d))).select("edge_id", F.round("strength", 9).alias("strength")),
        "strength_all_pairs": _commerce(lambda s, g: _pairs(s, g, similarity.strength(g), "sim")),
        "affinity_all_pairs": _commerce(lambda s, g: _pairs(s, g, similarity.affinity(g), "sim")),
        "coverage_all_pairs": _commerce(lambda s, g: _pairs(s, g, similarity.coverage(g), "sim", 4)),
        "dist_inverse_coverage": _commerce(lambda s, g: _pairs(s, g, similarity.distance(g, "inverse_coverage"), "dist")),
        "proximity_all_pairs": _commerce(lambda s, g: _pairs(s, g, similarity.proximity(g), "sim")),
        "coverage_artifacts": _artifacts,
        "distance_accuracy_q3": _distance_accuracy(3),
        "distance_accuracy_q5": _distance_accuracy(5),
        "kcenter_direction": _direction,
        "kcenter_optimum_k3": _commerce(_optimum),
        "kmedian": _commerce(lambda s, g: s.createDataFrame(list(summary.summarize_graph(g, "IE", "strength", "kmedian", 3).assignment.items()), "table string, center string")),
        "dominance_pairs": _dominance_pairs,
        "clustering_ic_compare": _dominance,
        "summary_compare": _compare,
        "suggest_k": _suggest,
        "scaling_graph": _scaling,
        "importance_stability": _two_instances,
        "distance_accuracy_instances": _accuracy_instances,
        "summary_accuracy_instances": _summary_instances,
        "summary_quality": _quality,
        "log_agreement": _commerce(_log),
        "fig1_edge_measures": _small_joins,
        "triangle_matrix": _triangle,
        "naive_model_rows": _naive_rows,
        "paths_explored": _explored,
        "walk_steps": _commerce(_steps),
        "edge_measures_extended": _stats,
        "unique_entropy": _unique,
        "incidence": lambda s, d: profile.incidence(c(s, d)),
        "ie_vs_ic_extended": _extended(_ie_vs_ic),
        "kcenter_unweighted_k3": _commerce(lambda s, g: s.createDataFrame([(g.names[i], g.names[x]) for i, x in enumerate(clustering.weighted_k_center(importance.entropy_importance(g), similarity.distance(g), 3, g.names, weighted=False)[1])], "table string, center string")),
        "dominance_summary_k3": _extended(lambda s, g: s.createDataFrame(list(summary.summarize_graph(g, "IC", "coverage", "dominance", 3).assignment.items()), "table string, center string")),
        "strength_closure_twin": _commerce(_closure),
        "strength_by_source": _commerce(lambda s, g: similarity.strength_frame(s, g).select("src", "dst", F.round("sim", 6).alias("sim"))),
        "importance_ve_squared_twin": _commerce(_squared),
        "value_sample_entropy": _value_sample,
        "matched_rows": lambda s, d: _edges(c(s, d), True),
        "unmatched_rows": lambda s, d: _edges(c(s, d), False),
        **{f"code_{h}": _codes(h) for h in ("union", "overlap", "except")},
        "asof_last_order": _asof,
        "session_users": _sessions,
        "window_hourly_entropy": _hourly,
        "json_flatten_entropy": _json,
    }
    for m in (*importance.MODELS, "FANOUT"):
        out[f"transfer_matrix_{m.lower()}"] = _commerce(lambda s, g, m=m: _pairs(s, g, importance.transfer_matrix(g, m), "p", keep=lambda v: v > 0))
        if m != "FANOUT":
            out[f"importance_{m.lower()}"] = _commerce(lambda s, g, m=m: _scores(s, g, importance.entropy_importance(g, m)))
    for kind in oracles.KINDS:
        out[f"dist_{kind}"] = _commerce(lambda s, g, kind=kind: _pairs(s, g, similarity.distance(g, kind), "dist"))
        for suffix, over in (("", _commerce), ("_extended", _extended)):
            out[f"nearest_customer_{kind}{suffix}"] = _nearest(kind, over)
            out[f"metric_audit_{kind}{suffix}"] = _audit(kind, over)
        for k in (2, 3, 4, 5):
            out[f"kcenter_{kind}_k{k}"] = _kcenter(kind, k)
    return out | {name: run for name, (run, _) in relational.QUERIES.items()}


def oracle_sql() -> dict[str, str]:
    return oracles.build(SECOND) | {name: sql for name, (_, sql) in relational.QUERIES.items() if sql}
