"""Statistics of attributes and edges: everything that reads the data, as built-in aggregates.

By default one aggregate counts the values of all attributes of all tables, under fixed-width keys (attribute, 128-bit
fingerprint), and a second one sums up each attribute: two shuffles for a whole catalog, of counts that were combined
before, which makes skewed values harmless. An edge needs three numbers (joined pairs and matched tuples of both sides), which
follow from the counts of the values of both ends: these meet in one more aggregate by (edge, fingerprint) for all edges
at once, and joined rows are never made. The layouts `per_column` and `per_edge` group each attribute by its own values, and join them,
which gives the same numbers.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..sources.catalog import Catalog, JoinEdge

LONG_TEXT = frozenset(("text", "html"))


def union(frames) -> DataFrame:
    return reduce(DataFrame.unionByName, frames)


def entropy_of_counts(c: Column) -> Column:
    """Base-2 entropy of a distribution from the counts of its values; mergeable sums only."""
    n = F.sum(c).cast("double")
    return F.log2(n) - F.sum(c * F.log2(c)) / n


def groupable(df: DataFrame, column: str) -> Column:
    """The column as a grouping key: long texts by a 128-bit fingerprint, variants as JSON."""
    c, kind = F.col(f"`{column}`"), dict(df.dtypes)[column]
    if column in LONG_TEXT:
        return F.when(c.isNotNull(), F.struct(F.xxhash64(c), F.xxhash64(c, F.lit(1))))
    return F.to_json(c) if kind == "variant" else c


def cardinalities(catalog: Catalog) -> DataFrame:
    return union(t.agg(F.count(F.lit(1)).alias("n")).select(F.lit(name).alias("table"), "n") for name, t in catalog.tables.items())


def histogram(df: DataFrame, columns=None, nulls: str = "value", layout: str = "per_column", flatten: bool = False) -> DataFrame:
    """(attr, value as text, cnt). Layouts: per_column, unpivot, grouping_sets; equal results."""
    if flatten:
        df = df.select("*", *[F.get_json_object("props", f"$.{k}").alias(f"props_{k}") for k in ("k",)]).drop("props") if "props" in df.columns else df
    columns = columns or df.columns
    text = {c: F.to_json(F.struct(groupable(df, c).alias("v"))) for c in columns}
    if nulls == "skip":
        text = {c: F.when(F.col(f"`{c}`").isNotNull(), x) for c, x in text.items()}
    if layout == "per_column":
        out = union(df.groupBy(text[c].alias("value")).agg(F.count(F.lit(1)).alias("cnt")).select(F.lit(c).alias("attr"), "value", "cnt") for c in columns)
    elif layout == "unpivot":
        out = df.select(*[text[c].alias(c) for c in columns]).unpivot([], list(columns), "attr", "value").groupBy("attr", "value").agg(F.count(F.lit(1)).alias("cnt"))
    else:
        flat = df.select(*[text[c].alias(c) for c in columns])
        own = [F.col(f"`{c}`") for c in columns]
        sets = flat.groupingSets([[c] for c in own], *own).agg(F.count(F.lit(1)).alias("cnt"), F.grouping_id().alias("g"))
        which = reduce(lambda w, i: w.when(F.col("g") == (1 << len(columns)) - 1 - (1 << (len(columns) - 1 - i)), F.lit(columns[i])), range(len(columns)), F.when(F.lit(False), F.lit("")))
        out = sets.select(which.alias("attr"), F.coalesce(*own).alias("value"), "cnt")
    return out.where("value IS NOT NULL") if nulls == "skip" else out


def _counts(df: DataFrame, columns: tuple[str, ...], nulls: str, modulus: int = 1) -> DataFrame:
    keys = [groupable(df, c).alias(f"k{i}") for i, c in enumerate(columns)]
    some = df.select(*keys)
    if nulls == "skip":
        some = some.where(reduce(lambda x, y: x & y, [F.col(k).isNotNull() for k in some.columns]))
    if modulus > 1:
        # by value, so that the counts of the values that stay are whole
        some = some.where(F.pmod(F.xxhash64(*[f"k{i}" for i in range(len(columns))]), F.lit(modulus)) == 0)
    return some.groupBy(*some.columns).agg(F.count(F.lit(1)).alias("c"))


def attribute(df: DataFrame, table: str, columns: tuple[str, ...], nulls: str = "value", modulus: int = 1) -> DataFrame:
    counts = _counts(df, columns, nulls, modulus)
    if modulus == 1:
        h = entropy_of_counts(F.col("c"))
        return counts.agg(F.sum("c").alias("n"), F.count(F.lit(1)).alias("ndv"), F.max("c").alias("max_cnt"), h.alias("entropy")).select(F.lit(table).alias("table"), F.lit(",".join(columns)).alias("attr"), "n", "ndv", "max_cnt", "entropy")
    # a ratio estimate: log2 n less the mean of log2 c over the tuples of the sampled values
    part = counts.agg((F.sum(F.col("c") * F.log2("c")) / F.sum("c")).alias("mean"), F.count(F.lit(1)).alias("d"), F.max("c").alias("max_cnt"))
    return part.crossJoin(df.agg(F.count(F.lit(1)).alias("n"))).select(F.lit(table).alias("table"), F.lit(",".join(columns)).alias("attr"), "n", (F.col("d") * modulus).alias("ndv"), "max_cnt", (F.log2("n") - F.coalesce("mean", F.lit(0.0))).alias("entropy"))


def _fingerprinted(parts: dict[str, tuple[DataFrame, list[Column], Column]]) -> DataFrame:
    """(id, a, b, ok) for each part (a table, the columns of a value, whether it can match) and each row, every table read once."""
    by_table: dict[int, list] = {}
    for name, (df, columns, ok) in parts.items():
        by_table.setdefault(id(df), [df]).append(F.struct(F.xxhash64(*columns).alias("a"), F.xxhash64(*columns, F.lit(1)).alias("b"), ok.alias("ok")).alias(name))
    return union(df.select(*own).unpivot([], df.select(*own).columns, "id", "v").select("id", "v.a", "v.b", "v.ok") for df, *own in by_table.values())


def entropies(catalog: Catalog, method: str = "exact", modulus: int = 16, nulls: str = "value", unique=(), layout: str = "one_pass") -> DataFrame:
    """(table, attr, n, ndv, max_cnt, entropy) of every attribute; n is null for a table without rows.

    unique: `table.attr` hints, whose entropy is log2 n without a shuffle of values. layout: one_pass or per_column.
    """
    out, parts = [], {}
    for name, t in catalog.tables.items():
        for c in t.columns:
            if f"{name}.{c}" in unique:
                out.append(t.agg(F.count(F.lit(1)).alias("n")).select(F.lit(name).alias("table"), F.lit(c).alias("attr"), "n", F.col("n").alias("ndv"), F.lit(1).cast("long").alias("max_cnt"), F.log2("n").alias("entropy")))
            elif method != "exact" or layout == "per_column":
                out.append(attribute(t, name, (c,), nulls, 1 if method == "exact" else modulus))
            else:
                parts[f"p{len(parts)}"] = (name, c, _part(t, c))
    if parts:
        counts, named = _counted(parts, nulls)
        out.append(F.broadcast(named).join(_summed(counts, "id"), "id", "left").select("table", "attr", "n", F.coalesce("ndv", F.lit(0)).alias("ndv"), "max_cnt", "entropy"))
    return union(out)


def _part(t: DataFrame, c: str) -> tuple[DataFrame, list[Column], Column]:
    value = groupable(t, c)
    return t, [F.to_json(F.array_sort(F.map_entries(value))) if dict(t.dtypes)[c].startswith("map") else value], F.col(f"`{c}`").isNotNull()


def _counted(parts: dict, nulls: str) -> tuple[DataFrame, DataFrame]:
    """(id, a, b, ok, c) of the values of all parts, and (id, table, attr) of their names."""
    rows = _fingerprinted({i: x for i, (_, _, x) in parts.items()})
    counts = (rows.where("ok") if nulls == "skip" else rows).groupBy("id", "a", "b", "ok").agg(F.count(F.lit(1)).alias("c"))
    return counts, rows.sparkSession.createDataFrame([(i, t, c) for i, (t, c, _) in parts.items()], "id string, table string, attr string")


def _summed(counts: DataFrame, *keys: str) -> DataFrame:
    return counts.groupBy(*keys).agg(F.sum("c").alias("n"), F.count(F.lit(1)).alias("ndv"), F.max("c").alias("max_cnt"), entropy_of_counts(F.col("c")).alias("entropy"))


def value_counts(catalog: Catalog, nulls: str = "value") -> DataFrame:
    """(table, attr, a, b, ok, c): how often each value, as a 128-bit fingerprint, is in each attribute; what a store keeps.

    Counts of disjoint parts of a table add up, so new rows need no second look at the old ones.
    """
    attrs = [(name, c, t) for name, t in catalog.tables.items() for c in t.columns]
    counts, named = _counted({f"p{i}": (name, c, _part(t, c)) for i, (name, c, t) in enumerate(attrs)}, nulls)
    return counts.join(F.broadcast(named), "id").select("table", "attr", "a", "b", "ok", "c")


def merged_counts(counts: DataFrame) -> DataFrame:
    """One row for each value of counts of several parts."""
    return counts.groupBy("table", "attr", "a", "b", "ok").agg(F.sum("c").alias("c"))


def entropies_of(counts: DataFrame) -> DataFrame:
    """The same numbers as `entropies`, of merged counts; an attribute without rows has no row."""
    return _summed(counts, "table", "attr")


def joint_entropy(df: DataFrame, columns, table: str = "", nulls: str = "value") -> DataFrame:
    return attribute(df, table, tuple(columns), nulls)


def information_content(profile: DataFrame) -> DataFrame:
    """(table, n, attr_entropy_sum, ic): the entropy of the key, log2 n, and of all attributes."""
    return profile.groupBy("table").agg(F.max("n").alias("n"), F.sum("entropy").alias("attr_entropy_sum")).withColumn("ic", F.log2("n") + F.col("attr_entropy_sum"))


def _common(a: str, b: str) -> str | None:
    """The type under which values of two numeric types are equal; None if they are the same."""
    if a == b:
        return None
    if "double" in (a, b) or "float" in (a, b):
        return "double"
    return "decimal(38,10)" if a.startswith("decimal") or b.startswith("decimal") else "bigint"


def edge_stats(catalog: Catalog, layout: str = "one_pass") -> DataFrame:
    """One row an edge: j, q_r, q_s, n_r, n_s, max counts, entropies of both ends and of their joinable parts. layout: one_pass or per_edge."""
    if layout == "per_edge":
        return union(_edge(catalog, e) for e in catalog.edges)
    parts, uses, ids = {}, [], {}
    for k, e in enumerate(catalog.edges):
        kinds = [_common(dict(catalog.tables[e.r].dtypes)[a], dict(catalog.tables[e.s].dtypes)[b]) for a, b in zip(e.r_cols, e.s_cols, strict=True)]
        for side, t, cols in (("r", e.r, e.r_cols), ("s", e.s, e.s_cols)):
            key = (t, cols, tuple(kinds))
            if key not in ids:
                ids[key] = f"e{len(ids)}"
                values = [groupable(catalog.tables[t], c).cast(kind) if kind else groupable(catalog.tables[t], c) for c, kind in zip(cols, kinds, strict=True)]
                parts[ids[key]] = (catalog.tables[t], values, reduce(lambda x, y: x & y, [F.col(f"`{c}`").isNotNull() for c in cols]))
            uses.append((ids[key], k, side))
    counts = _fingerprinted(parts).groupBy("id", "a", "b", "ok").agg(F.count(F.lit(1)).alias("c"))
    spark = counts.sparkSession
    met = counts.join(F.broadcast(spark.createDataFrame(uses, "id string, edge int, side string")), "id").groupBy("edge", "a", "b", "ok").agg(*[F.sum(F.when(F.col("side") == x, F.col("c"))).alias(f"c_{x}") for x in "rs"])
    both = F.col("ok") & F.col("c_r").isNotNull() & F.col("c_s").isNotNull()
    log = lambda x: F.col(f"c_{x}") * F.log2(f"c_{x}")
    sums = [F.sum(F.when(both, F.col("c_r").cast("decimal(38,0)") * F.col("c_s"))).cast("decimal(38,0)").alias("j")]
    for x in "rs":
        sums += [F.sum(f"c_{x}").alias(f"n_{x}"), F.max(f"c_{x}").alias(f"max_{x}"), F.sum(log(x)).alias(f"all_{x}"), F.sum(F.when(both, F.col(f"c_{x}"))).alias(f"q_{x}"), F.sum(F.when(both, log(x))).alias(f"l_{x}")]
    stats = met.groupBy("edge").agg(*sums)
    named = spark.createDataFrame([(k, e.id, e.r, ",".join(e.r_cols), e.s, ",".join(e.s_cols)) for k, e in enumerate(catalog.edges)], "edge int, edge_id string, r_table string, r_attr string, s_table string, s_attr string")
    zero = lambda c: F.coalesce(F.col(c), F.lit(0)).alias(c)
    h = [(F.log2(f"n_{x}") - F.col(f"all_{x}") / F.col(f"n_{x}")).alias(f"h_{x}") for x in "rs"]
    part = [((F.coalesce(f"q_{x}", F.lit(0)) * F.log2(f"n_{x}") - F.coalesce(f"l_{x}", F.lit(0.0))) / F.col(f"n_{x}")).alias(f"h_{x}_joinable") for x in "rs"]
    return F.broadcast(named).join(stats, "edge", "left").select("edge_id", "r_table", "r_attr", "s_table", "s_attr", "n_r", "n_s", "max_r", "max_s", F.coalesce("j", F.lit(0)).cast("decimal(38,0)").alias("j"), zero("q_r"), zero("q_s"), *h, *part)


def _edge(catalog: Catalog, e: JoinEdge) -> DataFrame:
    sides = []
    for t, cols, x in ((e.r, e.r_cols, "r"), (e.s, e.s_cols, "s")):
        counts = _counts(catalog.tables[t], cols, "value")
        total = counts.agg(F.sum("c").alias(f"n_{x}"), F.max("c").alias(f"max_{x}"), entropy_of_counts(F.col("c")).alias(f"h_{x}"))
        sides.append((counts.where(reduce(lambda a, b: a & b, [F.col(f"k{i}").isNotNull() for i in range(len(cols))])).withColumnRenamed("c", f"c_{x}"), total))
    (r, nr), (s, ns) = sides
    keys = [f"k{i}" for i in range(len(e.r_cols))]
    joined = r.join(s, keys)
    part = lambda x: (F.sum(F.col(f"c_{x}") * F.log2(f"c_{x}")), F.sum(f"c_{x}"))
    stats = joined.agg(F.coalesce(F.sum(F.col("c_r").cast("decimal(38,0)") * F.col("c_s")), F.lit(0)).cast("decimal(38,0)").alias("j"), F.coalesce(F.sum("c_r"), F.lit(0)).alias("q_r"), F.coalesce(F.sum("c_s"), F.lit(0)).alias("q_s"), F.coalesce(part("r")[0], F.lit(0.0)).alias("l_r"), F.coalesce(part("s")[0], F.lit(0.0)).alias("l_s"))
    one = stats.crossJoin(nr).crossJoin(ns)  # three rows of one each
    below = lambda x: ((F.col(f"q_{x}") * F.log2(F.col(f"n_{x}")) - F.col(f"l_{x}")) / F.col(f"n_{x}")).alias(f"h_{x}_joinable")
    return one.select(F.lit(e.id).alias("edge_id"), F.lit(e.r).alias("r_table"), F.lit(",".join(e.r_cols)).alias("r_attr"), F.lit(e.s).alias("s_table"), F.lit(",".join(e.s_cols)).alias("s_attr"), "n_r", "n_s", "max_r", "max_s", "j", "q_r", "q_s", "h_r", "h_s", below("r"), below("s"))


def edge_measures(stats: DataFrame) -> DataFrame:
    """af, f and maf of both sides, the kind of the edge and its strength."""
    d = lambda c: F.col(c).cast("double")
    out = [F.col("edge_id"), d("j").alias("j")]
    for x in "rs":
        out += [(d("j") / d(f"n_{x}")).alias(f"af_{x}"), (d(f"q_{x}") / d(f"n_{x}")).alias(f"f_{x}"), F.when(F.col(f"q_{x}") > 0, d("j") / d(f"q_{x}")).alias(f"maf_{x}")]
    kind = F.concat(F.when(F.col("max_r") == 1, "pk").otherwise("fk"), F.lit("-"), F.when(F.col("max_s") == 1, "pk").otherwise("fk")).alias("kind")
    strength = F.when(F.col("j") > 0, F.pow(d("q_r") * d("q_s"), F.lit(2)) / (d("n_r") * d("n_s") * d("j") * d("j"))).otherwise(0.0).alias("strength")
    return stats.select(*out, kind, strength)


def tuple_fanout(catalog: Catalog, e: JoinEdge, side: str = "r") -> DataFrame:
    """Every tuple of one side with its fanout along the edge."""
    (t, cols), (u, other) = ((e.r, e.r_cols), (e.s, e.s_cols)) if side == "r" else ((e.s, e.s_cols), (e.r, e.r_cols))
    own = catalog.tables[t]
    counts = catalog.tables[u].groupBy(*[F.col(c).alias(f"__{i}") for i, c in enumerate(other)]).agg(F.count(F.lit(1)).alias("__n"))
    on = reduce(lambda a, b: a & b, [own[c] == counts[f"__{i}"] for i, c in enumerate(cols)])
    return own.join(counts, on, "left").select(*[own[c] for c in own.columns], F.coalesce("__n", F.lit(0)).alias("fanout"))


def matched(catalog: Catalog, e: JoinEdge, side: str = "r", keep: bool = True) -> DataFrame:
    """The tuples of one side with (or without) a partner."""
    (t, cols), (u, other) = ((e.r, e.r_cols), (e.s, e.s_cols)) if side == "r" else ((e.s, e.s_cols), (e.r, e.r_cols))
    keys = catalog.tables[u].select(*[F.col(c).alias(f"__{i}") for i, c in enumerate(other)])
    own = catalog.tables[t]
    return own.join(keys, reduce(lambda a, b: a & b, [own[c] == keys[f"__{i}"] for i, c in enumerate(cols)]), "left_semi" if keep else "left_anti")


def incidence(catalog: Catalog) -> DataFrame:
    """(table, attr, q): edges at each attribute, the self loop included."""
    spark = next(iter(catalog.tables.values())).sparkSession
    ends = [(t, c) for e in catalog.edges for t, c in ((e.r, ",".join(e.r_cols)), (e.s, ",".join(e.s_cols)))]
    return spark.createDataFrame(ends, "table string, attr string").groupBy("table", "attr").agg((F.count(F.lit(1)) + 1).alias("q"))
