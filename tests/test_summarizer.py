import numpy as np
import pytest

from schema_digest import workloads
from schema_digest.operators import clustering, importance, metrics, profile, similarity
from schema_digest.plans.summary import summarize_graph
from schema_digest.sources.catalog import Catalog, EdgeTypeMismatch, JoinEdge, UnknownColumn

SF = "/root/testdata/sf0.001"


def pair(spark, r, s):
    frame = lambda v, c: spark.createDataFrame([(x,) for x in v], f"{c} int")
    c = Catalog({"R": frame(r, "a"), "S": frame(s, "b")}, (JoinEdge("e", "R", ("a",), "S", ("b",)),))
    return profile.edge_measures(profile.edge_stats(c)).first()


def test_fanout_measures_of_small_joins(spark):
    one = pair(spark, [1, 2, 3], [1, 2, 3])
    assert (one["af_r"], one["f_r"], one["maf_r"], one["strength"], one["kind"]) == (1, 1, 1, 1, "pk-pk")
    nine = [1] * 4 + [2] * 3 + [3] * 2
    two = pair(spark, nine, [1, 2, 3])
    assert (two["af_s"], two["f_s"], two["maf_s"], two["kind"]) == (3, 1, 3, "fk-pk")
    three = pair(spark, [1, 2, 3], [2, 3, 4])
    assert three["f_r"] == pytest.approx(2 / 3) and three["maf_r"] == 1 and three["strength"] == pytest.approx(4 / 9)
    four = pair(spark, nine, [1, 2, 3, 8, 9])
    assert four["af_s"] == pytest.approx(9 / 5) and four["f_s"] == pytest.approx(3 / 5) and four["strength"] == pytest.approx(1 / 5)
    none = pair(spark, [1, None], [2, None])
    assert none["j"] == 0 and none["strength"] == 0 and none["maf_r"] is None


def test_entropy_and_layouts(spark):
    t = spark.createDataFrame([(x, None) for x in "aaaabbbcc"], "v string, w int")
    assert profile.attribute(t, "t", ("v",)).first()["entropy"] == pytest.approx(1.5305, abs=1e-4)
    assert profile.attribute(t, "t", ("w",)).first()["entropy"] == 0
    rows = [sorted(map(tuple, profile.histogram(t, ["v"], layout=x).collect())) for x in ("per_column", "unpivot", "grouping_sets")]
    assert rows[0] == rows[1] == rows[2]


def test_bad_edges(spark):
    t = {"R": spark.createDataFrame([(1, "x")], "a int, b string"), "S": spark.createDataFrame([(1,)], "c int")}
    with pytest.raises(UnknownColumn):
        Catalog(t, (JoinEdge("e", "R", ("z",), "S", ("c",)),)).validate()
    with pytest.raises(EdgeTypeMismatch):
        Catalog(t, (JoinEdge("e", "R", ("b",), "S", ("c",)),)).validate()
    with pytest.raises(ValueError):
        Catalog({}, ()).validate()


def test_models_agree_and_are_stochastic(spark):
    g = workloads.graph(spark, SF)
    for model in (*importance.MODELS, "FANOUT"):
        p = importance.transfer_matrix(g, model)
        assert np.allclose(p.sum(1), 1) and (p >= -1e-12).all()
        direct = importance.stationary(p, g.ic)[0]
        assert np.allclose(direct, importance.stationary(importance.lazy(p, 0.3), g.ic, "power", eps=1e-11)[0], atol=1e-4)
        assert direct.sum() == pytest.approx(g.ic.sum())
    a = importance.cardinality_importance(g, 0.1)
    assert np.allclose(a, importance.cardinality_importance(g, 0.9)) and np.allclose(a, importance.stationary(importance.transfer_matrix(g, "FANOUT"), g.rows, "reversible")[0])


def test_distances_and_summary(spark):
    g = workloads.graph(spark, SF)
    s = similarity.strength(g)
    assert np.allclose(s, s.T) and similarity.metric_audit(1 - s)["triangle"] <= 1e-12
    score, d = importance.entropy_importance(g), similarity.distance(g)
    for k in (2, 3, 4):
        _, of = clustering.weighted_k_center(score, d, k, g.names)
        assert clustering.weighted_radius(score, d, of) <= clustering.approx_bound(score) * clustering.optimal_k_center(score, d, k)[1] + 1e-9
    with pytest.raises(clustering.InvalidK):
        clustering.weighted_k_center(score, d, 0, g.names)
    out = summarize_graph(g)
    assert out.labels[0] == "lineitem" and set(out.assignment) == set(g.names) and "lineitem" in out.render("dot")
    assert 0 <= metrics.summary_accuracy(g, out.of) <= 1


def test_strength_equals_all_simple_paths():
    g = workloads.random_graph(9, seed=3)
    brute = np.asarray(similarity._over_paths(g, lambda e, i: e.strength, 9, False))
    np.fill_diagonal(brute, 1)
    assert np.allclose(brute, similarity.strength(g))


def test_proximity_is_an_escape_probability():
    g = workloads.random_graph(6, seed=2)
    p, c = importance.transfer_matrix(g, "FANOUT"), 0.9
    got = similarity.proximity(g, c)
    for i in range(6):
        for j in range(6):
            if i != j:
                rest = [x for x in range(6) if x not in (i, j)]
                reach = np.linalg.solve(np.eye(len(rest)) - c * p[np.ix_(rest, rest)], c * p[rest, j])
                first = c * p[i, j] + c * p[i, rest] @ reach
                assert got[i, j] == pytest.approx(first, rel=1e-6)


def test_streamed_histogram_equals_batch(spark, tmp_path):
    from pyspark.sql import functions as F

    from schema_digest.streaming import profiles

    events = spark.read.parquet(f"{SF}/events.parquet")
    events.repartition(3).write.parquet(str(tmp_path / "in"))
    stream = profiles.event_stream(spark, str(tmp_path / "in"), events.schema)
    profiles.run_profile(profiles.histogram(stream, "event_type"), str(tmp_path / "out"), str(tmp_path / "cp"))
    last = spark.read.parquet(str(tmp_path / "out")).groupBy("value").agg(F.max_by("count", "batch").alias("n"))
    assert {tuple(r) for r in last.collect()} == {tuple(r) for r in events.groupBy("event_type").count().collect()}


def test_paths_have_no_silent_cap():
    from schema_digest.operators.graph import Edge, Graph

    edges = [Edge(f"e{i}", i, i + 1, "fk", "key", 10, (10, 10), (10, 10), (1.0, 1.0), (1.0, 1.0)) for i in range(9)]
    g = Graph([f"t{i}" for i in range(10)], np.full(10, 10.0), np.full(10, 5.0), np.full(10, 9.0), edges, {})
    for f in (similarity.affinity, similarity.coverage):
        assert f(g)[0, 9] > 0 and not f(g).truncated
        with pytest.warns(similarity.PathLimit):
            assert f(g, max_len=7)[0, 9] == 0


def test_layouts_of_a_catalog_profile_agree(spark):
    r = spark.createDataFrame([(1, 1, "x", {"k": 1}, -0.0), (2, 1, None, {"k": 1}, 0.0), (2, 2, "y", None, float("nan")), (None, 2, "y", {"k": 2}, float("nan"))], "a int, b int, c string, m map<string,int>, d double")
    t = spark.createDataFrame([(1, 1, "x"), (2, 2, "z"), (2, 2, None)], "a long, b long, c string")
    none = spark.createDataFrame([], "a int, day date")
    edges = (JoinEdge("one", "R", ("a",), "T", ("a",)), JoinEdge("two", "R", ("a", "b"), "T", ("a", "b")), JoinEdge("text", "R", ("c",), "T", ("c",)), JoinEdge("self", "R", ("a",), "R", ("b",)), JoinEdge("empty", "N", ("a",), "R", ("a",)))
    c = Catalog({"R": r, "T": t, "N": none}, edges)

    def rounded(df, *keys):
        return {tuple(x[k] for k in keys): tuple(None if v is None else round(float(v), 9) for k, v in x.asDict().items() if k not in keys and not isinstance(v, str)) for x in df.collect()}

    for nulls in ("value", "skip"):
        one, two = (rounded(profile.entropies(c, nulls=nulls, layout=x), "table", "attr") for x in ("one_pass", "per_column"))
        assert one == two and one["N", "a"][0] is None and len(one) == 10
    one, two = (rounded(profile.edge_stats(c, x), "edge_id") for x in ("one_pass", "per_edge"))
    assert {k: v for k, v in one.items() if k != ("empty",)} == {k: v for k, v in two.items() if k != ("empty",)}
    assert one["empty",][4:7] == (0, 0, 0)


def test_stored_counts_of_parts_add_up(spark, tmp_path):
    from pyspark.sql import functions as F

    from schema_digest.sources import store

    tables = {t: spark.read.parquet(f"{SF}/{t}.parquet") for t in ("orders", "customer", "events")}
    path = str(tmp_path / "counts")
    for i in range(3):
        store.save_part(Catalog({t: df.where(F.pmod(F.hash(df.columns[0]), F.lit(3)) == i) for t, df in tables.items()}, ()), path, str(i))
    store.save_part(Catalog({t: df.where(F.pmod(F.hash(df.columns[0]), F.lit(3)) == 0) for t, df in tables.items()}, ()), path, "0")  # again
    store.compact(spark, path, str(tmp_path / "one"))

    def rows(df):
        return {(r["table"], r["attr"]): (r["n"], r["ndv"], r["max_cnt"], round(r["entropy"], 9)) for r in df.collect()}

    whole = rows(profile.entropies(Catalog(tables, ())))
    assert rows(store.load_entropies(spark, path)) == whole == rows(store.load_entropies(spark, str(tmp_path / "one")))
    content = profile.information_content(store.load_entropies(spark, path))
    assert {r["table"] for r in content.collect()} == set(tables)


@pytest.fixture
def streamed(spark, tmp_path):
    """The events as one file, so that no row is late, and a function that runs a stream of them and reads what it wrote."""
    from schema_digest.streaming import profiles

    events = spark.read.parquet(f"{SF}/events.parquet")
    events.union(events.limit(50)).coalesce(1).write.parquet(str(tmp_path / "in"))

    def run(make, mode="append", runner=profiles.run_profile, **more):
        out = str(tmp_path / make.__name__)
        runner(make(profiles.event_stream(spark, str(tmp_path / "in"), events.schema)), sink=out, checkpoint=out + "_cp", **({"mode": mode} if runner is profiles.run_profile else {}), **more)
        return spark.read.parquet(out)

    return run, spark.read.parquet(str(tmp_path / "in"))


def closed(events, end):
    """The time that the watermark reaches, and the rows of a frame that end by then."""
    from pyspark.sql import functions as F

    last = events.agg(F.max(F.col("ts").cast("timestamp")) - F.expr("INTERVAL 10 MINUTES")).first()[0]
    return F.col(end) <= F.lit(last)


def test_windows_of_a_stream_and_their_drift(spark, streamed):
    from pyspark.sql import functions as F

    from schema_digest.streaming import profiles

    run, events = streamed

    def hourly(stream):
        return profiles.windowed_counts(stream, "event_type", "1 day")

    by_batch = events.withColumn("ts", F.col("ts").cast("timestamp")).groupBy(F.window("ts", "1 day"), "event_type").count().where(closed(events, "window.end"))
    want = {(r[0][0], r[1], r[2]) for r in by_batch.collect()}
    assert want and {(r[0][0], r[1], r[2]) for r in run(hourly).select("window", "event_type", "count").collect()} == want
    entropy = {r[0][0]: r[1] for r in profiles.windowed_entropy(by_batch).collect()}
    usual = float(np.median(list(entropy.values())))
    most = float(np.quantile([abs(x - usual) for x in entropy.values()], 0.8))

    def alarms(stream):
        return hourly(stream)

    found = {r[0][0] for r in run(alarms, runner=profiles.run_alarms, usual=usual, most=most).select("window").collect()}
    assert found == {w for w, x in entropy.items() if abs(x - usual) > most} and 0 < len(found) < len(entropy)


def test_sessions_repeats_and_joins_of_a_stream(spark, streamed):
    from pyspark.sql import functions as F

    from schema_digest.streaming import profiles

    run, events = streamed
    batch = events.withColumn("ts", F.col("ts").cast("timestamp")).groupBy(F.session_window("ts", "30 minutes"), "user_id").count().where(closed(events, "session_window.end"))
    assert sorted((r[0][0], r[1], r[2]) for r in run(profiles.sessions).select("session_window", "user_id", "count").collect()) == sorted((r[0][0], r[1], r[2]) for r in batch.collect())
    once = run(profiles.distinct_events)
    assert once.count() == events.select("event_id").distinct().count() < events.count()
    customers = spark.read.parquet(f"{SF}/customer.parquet")

    def joined(stream):
        return profiles.edge_counts(stream, customers)

    assert run(joined, "complete").agg(F.max("j")).first()[0] == events.join(customers, F.col("user_id") == F.col("c_custkey")).count()


def test_summary_from_sql(spark):
    from pyspark.sql import functions as F

    from schema_digest.functions.sqlapi import path_strength, register_sql
    from schema_digest.sources import catalog

    register_sql(spark, catalog.commerce(spark, SF))
    rows = spark.sql("SELECT * FROM schema_summary(3, 'IE', 'strength')").collect()
    want = summarize_graph(workloads.graph(spark, SF), k=3)
    assert {r["table"]: r["center"] for r in rows} == want.assignment and spark.table("schema_content").count() == len(want.assignment)
    assert spark.range(1).select(path_strength(F.array(F.lit(0.5), F.lit(0.5), F.lit(0.1)))).first()[0] == pytest.approx(0.025)


@pytest.fixture(scope="module")
def alone(tmp_path_factory):
    """Tables with fewer orders and events than those of SF, in a directory that has no other beside it."""
    import pathlib

    import pyarrow.parquet as pq

    folder = tmp_path_factory.mktemp("alone") / "tables"
    folder.mkdir()
    for file in pathlib.Path(SF).glob("*.parquet"):
        t = pq.read_table(file)
        pq.write_table(t.slice(0, len(t) // 3) if file.stem in ("orders", "events") else t, folder / file.name)
    return str(folder)


def equals_its_sql(spark, name, folder):
    import pathlib

    duckdb = pytest.importorskip("duckdb")
    db = duckdb.connect()
    for file in pathlib.Path(folder).glob("*.parquet"):
        db.execute(f"CREATE VIEW {file.stem} AS SELECT * FROM read_parquet('{file}')")
    want = sorted(db.execute(workloads.oracle_sql()[name]).fetchall())
    got = sorted(map(tuple, workloads.queries()[name](spark, folder).collect()))
    assert [r[:-1] for r in got] == [r[:-1] for r in want] and [r[-1] for r in got] == pytest.approx([r[-1] for r in want], abs=2e-6)


def test_stability_compares_with_the_instance_of_its_sql(spark, alone):
    equals_its_sql(spark, "importance_stability", alone)


def test_distance_accuracy_compares_with_the_instance_of_its_sql(spark, alone):
    equals_its_sql(spark, "distance_accuracy_instances", alone)


def test_summary_accuracy_compares_with_the_instance_of_its_sql(spark, alone):
    equals_its_sql(spark, "summary_accuracy_instances", alone)


@pytest.fixture(scope="module")
def repeating(tmp_path_factory):
    """The tables of SF with every row of documents and benchmark six times, ids and all."""
    import pathlib

    import pyarrow as pa
    import pyarrow.parquet as pq

    folder = tmp_path_factory.mktemp("repeating")
    for file in pathlib.Path(SF).glob("*.parquet"):
        t = pq.read_table(file)
        pq.write_table(pa.concat_tables([t] * 6) if file.stem in ("documents", "benchmark") else t, folder / file.name)
    return str(folder)


def test_stability_counts_rows_that_share_an_id(spark, repeating):
    equals_its_sql(spark, "importance_stability", repeating)


def test_distance_accuracy_counts_rows_that_share_an_id(spark, repeating):
    equals_its_sql(spark, "distance_accuracy_instances", repeating)


def test_containing_takes_every_pair_of_rows(spark):
    from collections import Counter

    from schema_digest.sources import catalog

    docs = [(1, "a bc d e"), (1, "a bc d e"), (1, "x a bc dd"), (None, "a bc d"), (2, None), (3, "no such"), (4, "")]
    items = [(7, "a bc d"), (7, "a bc d"), (7, "bc d"), (8, "a bc d"), (None, "a bc d"), (9, ""), (9, None), (6, "q")]
    want = Counter((i, j) for i, t in docs for j, x in items if t is not None and x is not None and x in t)
    got = catalog.containing(spark.createDataFrame(docs, "doc_id long, text string"), spark.createDataFrame(items, "item_id long, text string"))
    assert Counter(map(tuple, got.collect())) == want
