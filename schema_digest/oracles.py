"""DuckDB SQL over the given tables, generated from the declared columns and edges of the catalogs.

An Instance is one catalog over one set of tables; its methods add the common table expressions of a statistic once
and return their names, so that a query names what it needs and `sql` puts it together. All names of an instance end in
its tag, so that several of them fit one query.
"""

from __future__ import annotations

from .sources.catalog import CATEGORIES, COMMERCE_EDGES, EXTENDED_EDGES

COLUMNS = {
    "region": "r_regionkey r_name", "nation": "n_nationkey n_name n_regionkey", "customer": "c_custkey c_name c_nationkey c_acctbal c_mktsegment",
    "supplier": "s_suppkey s_name s_nationkey s_acctbal", "part": "p_partkey p_name p_brand p_type p_size p_retailprice",
    "orders": "o_orderkey o_custkey o_orderstatus o_totalprice o_orderdate o_orderpriority",
    "lineitem": "l_orderkey l_partkey l_suppkey l_linenumber l_quantity l_extendedprice l_discount l_tax l_returnflag l_linestatus l_shipdate",
    "events": "event_id ts user_id event_type value props"}
EXTENDED_COLUMNS = COLUMNS | {
    "documents": "doc_id text lang source n_chars", "embeddings": "vec_id embedding label", "pages": "page_id url html pg_lang pg_no", "benchmark": "item_id text", "labels": "doc_id quality toxic", "conversations": "conv_id turn role text",
    "shipment_history": "sh_orderkey sh_shipdate", "code_type": "ct_code", "calendar": "cal_day cal_month cal_year", "partsupp": "ps_partkey ps_suppkey ps_lines", "brand": "b_brand b_parts", "account": "ac_custkey ac_acctbal ac_segment",
    "event_user": "eu_user_id eu_first eu_events", "source_site": "ss_source ss_docs", "doc_benchmark": "db_doc_id db_item_id"}
#: The derived tables; {name} is the relation of another table.
DERIVED = {
    "pages": "SELECT *, regexp_extract(url, '://[^/]+/([a-z]+)/', 1) AS pg_lang, regexp_extract(url, '://[^/]+/[a-z]+/([0-9]+)', 1) AS pg_no FROM {pages}",
    "shipment_history": "SELECT l_orderkey AS sh_orderkey, l_shipdate AS sh_shipdate FROM {lineitem}",
    "code_type": " UNION ".join(f"SELECT {c} AS ct_code FROM {{{t}}}" for t, c in (("orders", "o_orderstatus"), ("lineitem", "l_returnflag"), ("lineitem", "l_linestatus"), ("orders", "o_orderpriority"), ("customer", "c_mktsegment"), ("part", "p_type"), ("events", "event_type"), ("documents", "lang"), ("conversations", "role"))),
    "calendar": "SELECT d AS cal_day, month(d) AS cal_month, year(d) AS cal_year FROM (SELECT unnest(generate_series(TIMESTAMP '1970-01-01', TIMESTAMP '2037-12-31', INTERVAL 1 DAY)) AS d)",
    "partsupp": "SELECT l_partkey AS ps_partkey, l_suppkey AS ps_suppkey, count(*) AS ps_lines FROM {lineitem} GROUP BY ALL",
    "brand": "SELECT p_brand AS b_brand, count(*) AS b_parts FROM {part} GROUP BY ALL",
    "account": "SELECT c_custkey AS ac_custkey, c_acctbal AS ac_acctbal, c_mktsegment AS ac_segment FROM {customer}",
    "event_user": "SELECT user_id AS eu_user_id, min(ts) AS eu_first, count(*) AS eu_events FROM {events} GROUP BY user_id",
    "source_site": "SELECT source AS ss_source, count(*) AS ss_docs FROM {documents} GROUP BY source",
    "doc_benchmark": "SELECT doc_id AS db_doc_id, item_id AS db_item_id FROM {documents} d JOIN {benchmark} b ON contains(d.text, b.text)",
}
MODELS = ("VE", "CE", "VJE", "CJE")
KINDS = ("strength", "coverage", "proximity")


class Instance:
    def __init__(self, tag: str = "", columns: dict[str, str] = COLUMNS, edges=COMMERCE_EDGES, folder: str | None = None, edited: bool = False):
        self.tag, self.columns, self.edges, self.parts = tag, columns, [e for e in edges if e.r in columns and e.s in columns], {}
        own = {t: f"read_parquet('{folder}/{t}.parquet')" if folder else t for t in EXTENDED_COLUMNS if t not in DERIVED or t == "pages"}
        self.relation = dict(own)
        for t, body in DERIVED.items():
            if t in columns:
                self.relation[t] = self.add(f"x_{t}", body.format(**own))
        if edited:
            used = " UNION ALL ".join(f"SELECT {e.r_cols[0]} FROM {self.relation[e.r]}" for e in self.edges if e.s == "calendar")
            self.relation["calendar"] = self.add("x_used_days", f"SELECT * FROM {self.relation['calendar']} WHERE cal_day IN ({used})")
        self.base()

    def add(self, name: str, body: str) -> str:
        self.parts.setdefault(name + self.tag, f"{name}{self.tag} AS MATERIALIZED ({body})")
        return name + self.tag

    def base(self) -> None:
        entropy = lambda t, c: f"SELECT '{t}' AS t, '{c}' AS a, sum(c) AS n, log2(sum(c)) - sum(c * log2(c)) / sum(c) AS h FROM (SELECT CAST(count(*) AS DOUBLE) AS c FROM {self.relation[t]} GROUP BY {c})"
        self.ent = self.add("ent", " UNION ALL ".join(entropy(t, c) for t, cs in self.columns.items() for c in cs.split()))
        self.ic = self.add("ic", f"SELECT t, max(n) AS n, log2(max(n)) + sum(h) AS ic FROM {self.ent} GROUP BY t")
        self.es = self.add("es", " UNION ALL ".join(map(self._edge, self.edges)))
        self.ends = self.add("ends", f"SELECT e, r AS src, ra AS a, s AS dst, hr AS h, jr AS hj, j / nr AS af, j / ns AS ag FROM {self.es} UNION ALL SELECT e, s, sa, r, hs, js, j / ns, j / nr FROM {self.es}")

    def _edge(self, e) -> str:
        counts = lambda t, cols, c: f"(SELECT {', '.join(f'{x} AS v{i}' for i, x in enumerate(cols))}, CAST(count(*) AS DOUBLE) AS {c} FROM {self.relation[t]} GROUP BY ALL)"
        keys, part = ", ".join(f"v{i}" for i in range(len(e.r_cols))), lambda x, f="": f"coalesce(sum(c{x} * (log2(n{x}) - log2(c{x})) / n{x}){f}, 0)"
        own = lambda t, x: f"(SELECT CAST(count(*) AS DOUBLE) AS n{x} FROM {self.relation[t]})"
        return (f"SELECT '{e.id}' AS e, '{e.r}' AS r, '{','.join(e.r_cols)}' AS ra, '{e.s}' AS s, '{','.join(e.s_cols)}' AS sa, max(nr) AS nr, max(ns) AS ns, max(cr) AS mr, max(cs) AS ms, coalesce(sum(cr * cs), 0) AS j, coalesce(sum(cr) FILTER (cs IS NOT NULL), 0) AS qr, coalesce(sum(cs) FILTER (cr IS NOT NULL), 0) AS qs, "
                f"{part('r')} AS hr, {part('s')} AS hs, {part('r', ' FILTER (cs IS NOT NULL)')} AS jr, {part('s', ' FILTER (cr IS NOT NULL)')} AS js "
                f"FROM {counts(e.r, e.r_cols, 'cr')} x FULL JOIN {counts(e.s, e.s_cols, 'cs')} y USING ({keys}), {own(e.r, 'r')}, {own(e.s, 's')}")  # fmt: skip

    def transfer(self, model: str) -> str:
        value = {"VE": "h / (ic + var)", "CE": "h / (q * ic)", "VJE": "hj / (ic + var)", "CJE": "hj / (q * ic)", "FANOUT": "af / tot"}[model]
        off = self.add(f"off_{model}", f"SELECT src, dst, sum({value}) AS p FROM {self.ends} JOIN (SELECT t AS src, ic FROM {self.ic}) USING (src) JOIN (SELECT src, sum(h) AS var, sum(af) AS tot FROM {self.ends} GROUP BY src) USING (src) JOIN (SELECT src, a, count(*) + 1 AS q FROM {self.ends} GROUP BY src, a) USING (src, a) GROUP BY src, dst")
        return self.add(f"m_{model}", f"SELECT src, dst, p FROM {off} UNION ALL SELECT t, t, 1 - coalesce((SELECT sum(p) FROM {off} WHERE src = t), 0) FROM {self.ic}")

    def scores(self, kind: str, times: int = 14) -> str:
        """t, raw, score (rounded): IE, IC, or a transfer model."""
        if kind == "IC":
            return self.add("s_IC", f"SELECT t, raw, round(raw, 4) AS score FROM (SELECT src AS t, (SELECT sum(n) FROM {self.ic}) * w / sum(w) OVER () AS raw FROM (SELECT src, sum(af * n) AS w FROM {self.ends} JOIN {self.ic} ON t = src GROUP BY src))")
        model = "VE" if kind == "IE" else kind
        m = self.transfer(model)
        for i in range(times):
            m = self.add(f"m_{model}_{i}", f"SELECT a.src, b.dst, sum(a.p * b.p) AS p FROM {m} a JOIN {m} b ON a.dst = b.src GROUP BY 1, 2")
        return self.add(f"s_{model}", f"SELECT dst AS t, sum(ic * p) AS raw, round(sum(ic * p), 4) AS score FROM {m} JOIN {self.ic} ON t = src GROUP BY dst")

    def ranked(self, kind: str) -> str:
        s = self.scores(kind)
        return self.add(f"r_{kind}", f"SELECT t, raw, score, CAST(row_number() OVER (ORDER BY score DESC, t) AS INTEGER) AS r FROM {s}")

    def paths(self, name: str, weight: str) -> str:
        """Simple paths with the product of their weights; `weight` over columns of steps."""
        step = self.add(f"step_{name}", f"SELECT src, dst, max({weight}) AS w FROM {self.ends} JOIN (SELECT e, pow(qr * qs, 2) / (nr * ns * j * j) AS st FROM {self.es} WHERE j > 0) USING (e) JOIN (SELECT src AS dst, sum(af) AS tot FROM {self.ends} GROUP BY 1) USING (dst) GROUP BY 1, 2")
        walk = f"walk_{name}{self.tag}"
        self.parts.setdefault(walk, f"{walk} AS (SELECT t AS src, t AS dst, [t] AS seen, CAST(1 AS DOUBLE) AS w, 0 AS len FROM {self.ic} UNION ALL SELECT o.src, s.dst, list_append(seen, s.dst), o.w * s.w, len + 1 FROM {walk} o JOIN {step} s ON o.dst = s.src WHERE NOT list_contains(seen, s.dst))")
        return walk

    def sim(self, kind: str) -> str:
        if kind == "strength":
            return self.add("sim_strength", f"SELECT a.t AS src, b.t AS dst, coalesce(max(w), 0) AS sim FROM {self.ic} a CROSS JOIN {self.ic} b LEFT JOIN {self.paths('st', 'st')} o ON o.src = a.t AND o.dst = b.t GROUP BY 1, 2")
        if kind == "affinity":
            return self.add("sim_affinity", f"SELECT src, dst, max(w / greatest(len, 1)) AS sim FROM {self.paths('af', '1 / af')} GROUP BY 1, 2")
        if kind == "coverage":
            return self.add("sim_coverage", f"SELECT src, dst, max(w) * max(n) AS sim, max(w) AS ratio FROM {self.paths('co', '(1 / af) * ag / tot')} JOIN {self.ic} ON t = dst GROUP BY 1, 2")
        a = self.add("px_a", f"SELECT src, dst, 0.9::DOUBLE * p AS p FROM {self.transfer('FANOUT')}")
        s = self.add("px_s", f"SELECT t AS src, t AS dst, 1::DOUBLE AS p FROM {self.ic}")
        for i in range(9):
            s, a = self.add(f"px_s{i}", f"SELECT src, dst, sum(p) AS p FROM (SELECT src, dst, p FROM {s} UNION ALL SELECT x.src, y.dst, x.p * y.p FROM {s} x JOIN {a} y ON x.dst = y.src) GROUP BY 1, 2"), self.add(f"px_a{i}", f"SELECT x.src, y.dst, sum(x.p * y.p) AS p FROM {a} x JOIN {a} y ON x.dst = y.src GROUP BY 1, 2")
        return self.add("sim_proximity", f"SELECT g.src, g.dst, CASE WHEN g.src = g.dst THEN 1 ELSE g.p / (i.p * j.p - g.p * h.p) END AS sim FROM {s} g JOIN {s} h ON h.src = g.dst AND h.dst = g.src JOIN {s} i ON i.src = g.src AND i.dst = g.src JOIN {s} j ON j.src = g.dst AND j.dst = g.dst")

    def dist(self, kind: str) -> str:
        return self.add(f"d_{kind}", f"SELECT src, dst, 1 - {'least(ratio, 1)' if kind == 'coverage' else 'sim'} AS d FROM {self.sim(kind)}")

    def kcenter(self, score: str, kind: str, k: int, reverse: bool | None = None, weighted: bool = True) -> tuple[str, str]:
        """(t, c): the center of each table; (i, t): the centers as they were opened. Unrolled rounds."""
        reverse = kind == "proximity" if reverse is None else reverse
        c, o = ("dst", "src") if reverse else ("src", "dst")
        s, d, name = self.scores(score), self.dist(kind), f"{score}_{kind}{'_r' if reverse else ''}{'' if weighted else '_u'}"
        opened = self.add(f"c_{name}_1", f"SELECT 1 AS i, t FROM (SELECT t FROM {s} ORDER BY score DESC, t LIMIT 1)")
        of = self.add(f"g_{name}_1", f"SELECT s.t, x.t AS c FROM {s} s, {opened} x")
        for i in range(2, k + 1):
            far = "round(score * d, 9)" if weighted else "round(d, 9)"
            new = self.add(f"n_{name}_{i}", f"SELECT g.t FROM {of} g JOIN {s} s ON s.t = g.t JOIN {d} d ON d.{c} = g.c AND d.{o} = g.t WHERE g.t NOT IN (SELECT t FROM {opened}) ORDER BY {far} DESC, g.t LIMIT 1")
            of = self.add(f"g_{name}_{i}", f"SELECT g.t, CASE WHEN g.t = n.t OR (g.t NOT IN (SELECT t FROM {opened}) AND round(x.d, 9) < round(d.d, 9)) THEN n.t ELSE g.c END AS c FROM {of} g CROSS JOIN {new} n JOIN {d} d ON d.{c} = g.c AND d.{o} = g.t JOIN {d} x ON x.{c} = n.t AND x.{o} = g.t")
            opened = self.add(f"c_{name}_{i}", f"SELECT * FROM {opened} UNION ALL SELECT {i}, t FROM {new}")
        return of, opened

    def categories(self) -> str:
        return self.add("cats", "SELECT * FROM (VALUES " + ", ".join(f"('{t}', '{c}')" for t, c in CATEGORIES.items() if t in self.columns) + ") v(t, cat)")

    def accuracy(self, of: str) -> str:
        """(center, n, m) of each cluster."""
        return f"SELECT g.c AS center, CAST(count(*) AS INTEGER) AS n, CAST(count(*) FILTER (a.cat = b.cat) AS INTEGER) AS m FROM {of} g JOIN {self.categories()} a ON a.t = g.t JOIN {self.categories()} b ON b.t = g.c GROUP BY g.c"

    def near_accuracy(self, kind: str, q: int) -> str:
        """One row: acc_all, acc_no_dimension, sd."""
        cats = self.categories()
        near = f"SELECT src, dst, rank() OVER (PARTITION BY src ORDER BY round(d, 9)) AS r FROM {self.dist(kind)} WHERE src <> dst"
        share = f"SELECT src, any_value(a.cat) AS cat, count(*) FILTER (a.cat = b.cat) / CAST(count(*) AS DOUBLE) AS share FROM ({near}) JOIN {cats} a ON a.t = src JOIN {cats} b ON b.t = dst WHERE r <= {q} GROUP BY src"
        return f"SELECT '{kind}' AS distance, round(avg(share), 6) AS acc_all, round(avg(share) FILTER (cat <> 'Dimension'), 6) AS acc_no_dimension, round(stddev_pop(share), 6) AS sd FROM ({share})"

    def dominates(self) -> str:
        cov = self.sim("coverage")
        total = lambda x, y: f"(SELECT sum(sim) FROM {cov} WHERE src = {x}.t AND dst <> {y}.t)"
        return self.add("dom", f"SELECT a.t, b.t AS dominated FROM {self.ic} a, {self.ic} b WHERE a.t <> b.t AND {total('a', 'a')} >= {total('b', 'a')}")

    def dominance(self, k: int) -> str:
        """One row (cs): the centers of the dominance summary; candidates one after the other, by recursion."""
        cand = self.add("cand", f"SELECT t, r AS i FROM {self.ranked('IC')}")
        pairs = self.add("doms", f"SELECT list(t || '>' || dominated) AS l FROM {self.dominates()}")
        name = f"greedy_{k}{self.tag}"
        self.parts.setdefault(name, f"{name} AS (SELECT 0 AS i, CAST([] AS VARCHAR[]) AS cs UNION ALL SELECT s.i + 1, CASE WHEN len(cs) = {k} OR len(list_filter(cs, lambda x: list_contains(l, x || '>' || c.t))) > 0 THEN cs ELSE list_append(list_filter(cs, lambda x: NOT list_contains(l, c.t || '>' || x)), c.t) END FROM {name} s JOIN {cand} c ON c.i = s.i + 1 CROSS JOIN {pairs})")
        return self.add(f"greedy_end_{k}", f"SELECT cs FROM {name} ORDER BY i DESC LIMIT 1")

    def best_coverer(self, k: int) -> str:
        """(t, c) of the dominance summary."""
        return self.add(f"coverer_{k}", f"SELECT dst AS t, CASE WHEN list_contains(cs, dst) THEN dst ELSE src END AS c FROM {self.sim('coverage')}, {self.dominance(k)} WHERE list_contains(cs, src) QUALIFY row_number() OVER (PARTITION BY dst ORDER BY sim DESC, list_position(cs, src)) = 1")

    def subsets(self, cost: str) -> str:
        """(a, b, c, cost) of all three tables; cost: an aggregate over s.raw and m, the distance of the nearest of them."""
        s, d = self.scores("IE"), self.dist("strength")
        return f"SELECT a, b, c, {cost} AS cost FROM (SELECT a.t AS a, b.t AS b, c.t AS c, s.raw, least(x.d, y.d, z.d) AS m FROM {s} a JOIN {s} b ON a.t < b.t JOIN {s} c ON b.t < c.t CROSS JOIN {s} s JOIN {d} x ON x.src = a.t AND x.dst = s.t JOIN {d} y ON y.src = b.t AND y.dst = s.t JOIN {d} z ON z.src = c.t AND z.dst = s.t) GROUP BY a, b, c"


def sql(select: str, *instances: Instance) -> str:
    return "WITH RECURSIVE " + ", ".join(p for i in instances for p in i.parts.values()) + " " + select


def commerce(tag: str = "", **how) -> Instance:
    return Instance(tag, **how)


def extended(tag: str = "", **how) -> Instance:
    return Instance(tag, EXTENDED_COLUMNS, EXTENDED_EDGES, **how)


def _each(f, make=commerce) -> str:
    """SQL of f(instance), whose methods must have run before the parts are listed."""
    i = make()
    return sql(f(i), i)


def _summary(i: Instance, score: str = "IE", kind: str = "strength", k: int = 3) -> str:
    of, opened = i.kcenter(score, kind, k)
    return f'SELECT CAST(o.i - 1 AS INTEGER) AS cluster_id, g.c AS center, g.t AS "table", s.score, round(d.d, 6) AS dist_to_center FROM {of} g JOIN {opened} o ON o.t = g.c JOIN {i.scores(score)} s ON s.t = g.t JOIN {i.dist(kind)} d ON d.src = g.c AND d.dst = g.t'


def _compare(i: Instance, scores=("IE", "IC"), kinds=KINDS, ks=(2, 3, 4, 5)) -> str:
    out = []
    for score in scores:
        for kind in kinds:
            for k in ks:
                own = i.add(f"acc_{score}_{kind}_{k}", i.accuracy(i.kcenter(score, kind, k)[0]))
                lead = f"SELECT '{score}' AS importance, '{kind}' AS distance, {k} AS k, "
                out += [lead + f"center, n, m, round(m / CAST(n AS DOUBLE), 6) AS acc FROM {own}", lead + f"'(all)', CAST(sum(n) AS INTEGER), CAST(sum(m) AS INTEGER), round(sum(m) / CAST(sum(n) AS DOUBLE), 6) FROM {own}"]
    return " UNION ALL ".join(out)


def _ic_compare(i: Instance) -> str:
    out = []
    for k in range(1, 7):
        acc = lambda of: f"(SELECT round(sum(m) / CAST(sum(n) AS DOUBLE), 6) FROM ({i.accuracy(of)}))"
        of, opened = i.kcenter("IC", "coverage", k)
        out += [f"SELECT 'dominance' AS method, {k} AS k, CAST(len(cs) AS INTEGER) AS clusters, array_to_string(cs, ',') AS centers, {acc(i.best_coverer(k))} AS acc FROM {i.dominance(k)}",
                f"SELECT 'kcenter', {k}, {k}, (SELECT string_agg(t, ',' ORDER BY i) FROM {opened}), {acc(of)}"]
    return " UNION ALL ".join(out)


def _suggest(i: Instance) -> str:
    sizes = i.add("sizes", " UNION ALL ".join(f"SELECT {k} AS k, CAST(count(*) AS INTEGER) AS size FROM {of} WHERE c = (SELECT t FROM {opened} WHERE i = {k})" for k in range(1, 11) for of, opened in [i.kcenter("IE", "strength", k)]))
    stop = i.add("stop", f"SELECT coalesce(min(k) FILTER (size = 1), 10) AS last, coalesce(greatest(1, min(k) FILTER (size = 1) - 1), 10) AS best FROM {sizes}")
    return f"SELECT CAST(k AS INTEGER) AS k, size AS new_cluster_size, k = best AS suggested FROM {sizes}, {stop} WHERE k <= last"


def _models(i: Instance) -> str:
    return " UNION ALL ".join(f"SELECT '{m}' AS model, r AS rank, t AS \"table\", score FROM {i.ranked(m)} WHERE r <= 5" for m in MODELS)


def _top(a: str, b: str, t: int = 7) -> str:
    return f"(SELECT CAST(count(*) AS INTEGER) FROM {a} x JOIN {b} y USING (t) WHERE x.r <= {t} AND y.r <= {t})"


def _rivals(i: Instance, top: int = 5) -> str:
    ie, ic = i.ranked("IE"), i.ranked("IC")
    return f'SELECT a.t AS "table", a.r AS rank_ie, b.r AS rank_ic, round(c.ic, 4) AS start_ie, CAST(c.n AS DOUBLE) AS start_ic, a.score AS score_ie, b.score AS score_ic FROM {ie} a JOIN {ic} b USING (t) JOIN {i.ic} c USING (t) WHERE a.r <= {top} OR b.r <= {top}'


def _nearest(i: Instance, kind: str, q: int = 5) -> str:
    return f"SELECT dst AS neighbour, round(d, 6) AS dist, CAST(rank() OVER (ORDER BY d) AS INTEGER) AS rank FROM (SELECT dst, round(d, 9) AS d FROM {i.dist(kind)} WHERE src = 'customer' AND dst <> 'customer') QUALIFY rank <= {q}"


def _audit(i: Instance, kind: str) -> str:
    d = i.dist(kind)
    return f"SELECT round(max(ac.d - ab.d - bc.d), 6) AS triangle, (SELECT round(max(abs(x.d - y.d)), 6) FROM {d} x JOIN {d} y ON x.src = y.dst AND x.dst = y.src) AS asymmetry FROM {d} ab JOIN {d} bc ON ab.dst = bc.src JOIN {d} ac ON ac.src = ab.src AND ac.dst = bc.dst"


def _two_instances(first: str) -> dict[str, str]:
    """SQL that also reads a second directory."""
    make = lambda: (extended(), extended("_b", folder=first))
    out = {}
    a, b = make()
    x = {s: (a.ranked(s), b.ranked(s)) for s in ("IE", "IC")}
    out["importance_stability"] = sql(" UNION ALL ".join(f"SELECT '{s}' AS importance, t AS \"table\", p.r AS rank_here, q.r AS rank_there, CAST(q.r - p.r AS INTEGER) AS move, {_top(*x[s])} AS shared_top FROM {x[s][0]} p JOIN {x[s][1]} q USING (t) WHERE p.r <= 7 OR q.r <= 7" for s in x), a, b)
    a, b = make()
    body = " UNION ALL ".join(f"SELECT '{n}' AS instance, {q} AS q, * FROM ({i.near_accuracy(kind, q)})" for n, i in (("here", a), ("there", b)) for q in (3, 5) for kind in KINDS)
    out["distance_accuracy_instances"] = sql(body, a, b)
    a, b = make()
    body = " UNION ALL ".join(f"SELECT '{n}' AS instance, importance, distance, k, acc FROM ({_compare(i, ks=(3, 4))}) WHERE center = '(all)'" for n, i in (("here", a), ("there", b)))
    out["summary_accuracy_instances"] = sql(body, a, b)
    return out


def build(second: str = "/root/testdata/sf0.001") -> dict[str, str]:
    sides = [(e, x, t, c, u, d) for e in COMMERCE_EDGES for x, t, c, u, d in (("r", e.r, e.r_cols[0], e.s, e.s_cols[0]), ("s", e.s, e.s_cols[0], e.r, e.r_cols[0]))]
    strength = "round(pow(qr * qs, 2) / (nr * ns * j * j), 9) AS strength"
    out = {
        "summary_flagship": _each(_summary),
        "table_cardinality": " UNION ALL ".join(f"SELECT '{t}' AS \"table\", count(*) AS n FROM {t}" for t in COLUMNS),
        "column_entropy": _each(lambda i: f'SELECT t AS "table", a AS attr, round(h, 6) AS h FROM {i.ent}'),
        "joint_entropy_partsupp": "SELECT round(log2(sum(c)) - sum(c * log2(c)) / sum(c), 6) AS h FROM (SELECT CAST(count(*) AS DOUBLE) AS c FROM lineitem GROUP BY l_partkey, l_suppkey)",
        "information_content": _each(lambda i: f'SELECT t AS "table", round(ic, 4) AS ic FROM {i.ic}'),
        "unique_entropy": "SELECT 'orders' AS \"table\", 'o_orderkey' AS attr, count(*) AS n, round(log2(count(*)), 6) AS h, count(*) = count(DISTINCT o_orderkey) AS holds FROM orders UNION ALL SELECT 'customer', 'c_custkey', count(*), round(log2(count(*)), 6), count(*) = count(DISTINCT c_custkey) FROM customer",
        "incidence": _each(lambda i: f'SELECT src AS "table", a AS attr, count(*) + 1 AS q FROM {i.ends} GROUP BY src, a'),
        "edge_measures": _each(lambda i: f"SELECT e AS edge_id, j, round(j / nr, 6) AS af_r, round(qr / nr, 6) AS f_r, round(j / qr, 6) AS maf_r, round(j / ns, 6) AS af_s, round(qs / ns, 6) AS f_s, round(j / qs, 6) AS maf_s, (CASE WHEN mr = 1 THEN 'pk' ELSE 'fk' END) || '-' || (CASE WHEN ms = 1 THEN 'pk' ELSE 'fk' END) AS kind, {strength} FROM {i.es}"),
        "edge_measures_extended": _each(lambda i: f"SELECT e AS edge_id, j, qr AS q_r, qs AS q_s, nr AS n_r, ns AS n_s, {strength} FROM {i.es}", extended),
        "edge_measures_rowjoin": " UNION ALL ".join(f"SELECT '{e.id}' AS edge_id, (SELECT count(*) FROM {e.r} x JOIN {e.s} y ON x.{e.r_cols[0]} = y.{e.s_cols[0]}) AS j, (SELECT count(*) FROM {e.r} WHERE {e.r_cols[0]} IN (SELECT {e.s_cols[0]} FROM {e.s})) AS q_r, (SELECT count(*) FROM {e.s} WHERE {e.s_cols[0]} IN (SELECT {e.r_cols[0]} FROM {e.r})) AS q_s" for e in COMMERCE_EDGES),
        # four small joins: one-to-one; all of a side matched; two keys shared; both
        "fig1_edge_measures": "SELECT * FROM (VALUES ('a', 1.0::DOUBLE, 1.0::DOUBLE, 1.0::DOUBLE, 1.0::DOUBLE, 1.0::DOUBLE, 1.0::DOUBLE, 1.0::DOUBLE), ('b', 1, 1, 1, 3, 1, 3, 0.333333333), ('c', 0.666667, 0.666667, 1, 0.666667, 0.666667, 1, 0.444444444), ('d', 1, 1, 1, 1.8, 0.6, 3, 0.2)) v(name, af_r, f_r, maf_r, af_s, f_s, maf_s, strength)",
        "tuple_fanout_orders": "SELECT fanout, count(*) AS n FROM (SELECT c_custkey, count(o_orderkey) AS fanout FROM customer LEFT JOIN orders ON o_custkey = c_custkey GROUP BY c_custkey) GROUP BY fanout",
        "joinable_entropy": _each(lambda i: f"SELECT e AS edge_id, round(jr, 6) AS h_r, round(js, 6) AS h_s FROM {i.es}"),
        "naive_model_rows": _each(lambda i: f'SELECT src AS "table", round(sum(h) / any_value(ic), 6) AS total FROM {i.ends} JOIN {i.ic} ON t = src GROUP BY src', extended),
        "triangle_matrix": _each(lambda i: f"SELECT src, dst, round(p, 6) AS p FROM {i.transfer('VE')} WHERE round(p, 6) > 0", lambda: Instance("", {t: EXTENDED_COLUMNS[t] for t in ("lineitem", "part", "partsupp")}, EXTENDED_EDGES)),
        "importance_cardinality": _each(lambda i: f'SELECT t AS "table", score, r AS rank FROM {i.ranked("IC")}'),
        "importance_content_only": _each(lambda i: f'SELECT t AS "table", round(ic, 4) AS score FROM {i.ic}'),
        "importance_naive_rows": " UNION ALL ".join(f"SELECT '{t}' AS \"table\", CAST(count(*) AS DOUBLE) AS score FROM {t}" for t in COLUMNS),
        "importance_naive_columns": " UNION ALL ".join(f"SELECT '{t}' AS \"table\", CAST({len(c.split())} AS DOUBLE) AS score" for t, c in COLUMNS.items()),
        "importance_naive_degree": " UNION ALL ".join(f"SELECT '{t}' AS \"table\", CAST({sum(t in (e.r, e.s) for e in COMMERCE_EDGES)} AS DOUBLE) AS score" for t in COLUMNS),
        "ie_vs_ic_top5": _each(_rivals),
        "ie_vs_ic_extended": _each(_rivals, extended),
        "importance_models_top5": _each(_models, extended),
        "importance_stability_top": _each(lambda i: " UNION ALL ".join(f"SELECT '{a}' AS a, '{b}' AS b, {_top(i.ranked(a), i.ranked(b))} AS shared" for a in ("IE", "IC", "CE", "VJE", "CJE") for b in ("IE", "IC", "CE", "VJE", "CJE")), extended),
        "edge_strength": _each(lambda i: f"SELECT e AS edge_id, {strength} FROM {i.es}"),
        "dist_inverse_coverage": _each(lambda i: f"SELECT src, dst, round(1 / sim, 6) AS dist FROM {i.sim('coverage')}"),
        "coverage_artifacts": _each(lambda i: f"SELECT src, dst, round(ratio, 4) AS ratio FROM {i.sim('coverage')} WHERE src <> dst AND ratio > 1 + 1e-9", extended),
        "paths_explored": _each(lambda i: " UNION ALL ".join(f"SELECT {n} AS max_len, count(*) FILTER (len > 0 AND len <= {n}) AS explored, coalesce(bool_or(len > {n}), false) AS truncated FROM {i.paths('af', '1 / af')}" for n in (3, 7, 22)), extended),
        "distance_accuracy_q3": _each(lambda i: " UNION ALL ".join(i.near_accuracy(k, 3) for k in KINDS), extended),
        "distance_accuracy_q5": _each(lambda i: " UNION ALL ".join(i.near_accuracy(k, 5) for k in KINDS), extended),
        "kcenter_direction": _each(lambda i: " UNION ALL ".join(f"SELECT '{kind}' AS distance, '{'to_center' if r else 'from_center'}' AS direction, center, n, m, round(m / CAST(n AS DOUBLE), 6) AS acc FROM ({i.accuracy(i.kcenter('IE', kind, 3, r)[0])})" for kind in ("coverage", "proximity") for r in (False, True)), extended),
        "kcenter_unweighted_k3": _each(lambda i: f'SELECT t AS "table", c AS center FROM {i.kcenter("IE", "strength", 3, weighted=False)[0]}'),
        "kcenter_optimum_k3": _each(lambda i: f"SELECT round((SELECT min(cost) FROM ({i.subsets('max(raw * m)')})), 4) AS optimum, round((SELECT max(s.raw * d.d) FROM {i.kcenter('IE', 'strength', 3)[0]} g JOIN {i.scores('IE')} s ON s.t = g.t JOIN {i.dist('strength')} d ON d.src = g.c AND d.dst = g.t), 4) AS greedy, (SELECT round(least(3, max(raw) / min(raw)), 6) FROM {i.scores('IE')}) AS bound"),
        # the swaps end in the best of all sets of three here
        "kmedian": _each(lambda i: f'SELECT d.dst AS "table", d.src AS center FROM (SELECT a, b, c FROM ({i.subsets("sum(raw * m)")}) ORDER BY cost LIMIT 1) x JOIN {i.dist("strength")} d ON d.src IN (x.a, x.b, x.c) QUALIFY row_number() OVER (PARTITION BY d.dst ORDER BY round(d.d, 9), d.src) = 1'),
        "dominance_pairs": _each(lambda i: f'SELECT t AS "table", dominated FROM {i.dominates()}', extended),
        "dominance_summary_k3": _each(lambda i: f'SELECT t AS "table", c AS center FROM {i.best_coverer(3)}', extended),
        "clustering_ic_compare": _each(_ic_compare, extended),
        "summary_compare": _each(_compare, extended),
        "summary_quality": _each(lambda i: " UNION ALL ".join(f"SELECT '{kind}' AS distance, {k} AS k, (SELECT round(max(n) / CAST(sum(n) AS DOUBLE), 6) FROM ({i.accuracy(of)})) AS largest, (SELECT CAST(count(*) AS INTEGER) FROM ({i.accuracy(of)}) WHERE n = 1) AS singletons, (SELECT CAST(count(DISTINCT cat) AS INTEGER) FROM {opened} JOIN {i.categories()} USING (t)) AS categories, (SELECT round(sum(sim), 2) FROM {of} g JOIN {i.sim('coverage')} v ON v.src = g.c AND v.dst = g.t) AS total_coverage" for kind in KINDS for k in (3, 5) for of, opened in [i.kcenter("IE", kind, k)]), extended),
        "suggest_k": _each(_suggest, extended),
        "log_agreement": _each(lambda i: " UNION ALL ".join(f"SELECT '{s}' AS importance, round(corr(a, b), 6) AS agreement FROM (SELECT row_number() OVER (ORDER BY score, t) AS a, row_number() OVER (ORDER BY n, t) AS b FROM {i.scores(s)} JOIN {i.ic} USING (t))" for s in ("IE", "IC"))),
        "matched_rows": " UNION ALL ".join(f"SELECT '{e.id}' AS edge_id, '{x}' AS side, count(*) AS n FROM {t} WHERE EXISTS (SELECT 1 FROM {u} o WHERE o.{d} = {t}.{c})" for e, x, t, c, u, d in sides),
        "unmatched_rows": " UNION ALL ".join(f"SELECT '{e.id}' AS edge_id, '{x}' AS side, count(*) AS n FROM {t} WHERE NOT EXISTS (SELECT 1 FROM {u} o WHERE o.{d} = {t}.{c})" for e, x, t, c, u, d in sides),
        "code_union": "SELECT o_orderstatus AS code FROM orders UNION SELECT l_linestatus FROM lineitem UNION SELECT l_returnflag FROM lineitem",
        "code_overlap": "SELECT o_orderstatus AS code FROM orders INTERSECT SELECT l_linestatus FROM lineitem",
        "code_except": "SELECT o_orderstatus AS code FROM orders EXCEPT SELECT l_linestatus FROM lineitem",
        "asof_last_order": "SELECT event_id, max(o_orderdate) AS last_order FROM events JOIN orders ON o_custkey = user_id AND o_orderdate <= ts GROUP BY event_id",
        "window_hourly_entropy": "SELECT hour, round(log2(sum(c)) - sum(c * log2(c)) / sum(c), 6) AS h FROM (SELECT date_trunc('hour', ts) AS hour, event_type, CAST(count(*) AS DOUBLE) AS c FROM events GROUP BY 1, 2) GROUP BY hour",
        "json_flatten_entropy": "SELECT round(log2(sum(c)) - sum(c * log2(c)) / sum(c), 6) AS h FROM (SELECT json_extract_string(props, '$.k') AS k, CAST(count(*) AS DOUBLE) AS c FROM events GROUP BY 1)",
        "session_users": "SELECT user_id, CAST(sum(fresh) AS BIGINT) AS sessions FROM (SELECT user_id, CASE WHEN lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) IS NULL OR ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) >= INTERVAL 30 MINUTE THEN 1 ELSE 0 END AS fresh FROM events) GROUP BY user_id",
    }
    a, b = extended(), extended("_b", edited=True)
    moves = []
    for m in ("VE", "VJE"):
        x, y = a.ranked(m), b.ranked(m)
        moves.append(f"SELECT '{m}' AS model, t AS \"table\", p.r AS rank_before, q.r AS rank_after, CAST(q.r - p.r AS INTEGER) AS move, p.score AS score_before, q.score AS score_after FROM {x} p JOIN {y} q USING (t) WHERE p.r <= 7 OR q.r <= 7 OR t = 'calendar'")
    out["importance_local_edit"] = sql(" UNION ALL ".join(moves), a, b)
    out |= _two_instances(second)
    pairs = lambda kind, digits=6: _each(lambda i: f"SELECT src, dst, round(sim, {digits}) AS sim FROM {i.sim(kind)}")
    out |= {"strength_all_pairs": pairs("strength"), "strength_closure_twin": pairs("strength"), "strength_by_source": pairs("strength"), "affinity_all_pairs": pairs("affinity"), "coverage_all_pairs": pairs("coverage", 4), "proximity_all_pairs": pairs("proximity")}
    for model in (*MODELS, "FANOUT"):
        out[f"transfer_matrix_{model.lower()}"] = _each(lambda i, model=model: f"SELECT src, dst, round(p, 6) AS p FROM {i.transfer(model)} WHERE round(p, 6) > 0")
        if model != "FANOUT":
            out[f"importance_{model.lower()}"] = _each(lambda i, model=model: f'SELECT t AS "table", score, r AS rank FROM {i.ranked(model)}')
    out["importance_ve_squared_twin"] = _each(lambda i: f'SELECT t AS "table", score FROM {i.scores("VE")}')
    for kind in KINDS:
        out[f"dist_{kind}"] = _each(lambda i, kind=kind: f"SELECT src, dst, round(d, 6) AS dist FROM {i.dist(kind)}")
        for suffix, make in (("", commerce), ("_extended", extended)):
            out[f"nearest_customer_{kind}{suffix}"] = _each(lambda i, kind=kind: _nearest(i, kind), make)
            out[f"metric_audit_{kind}{suffix}"] = _each(lambda i, kind=kind: _audit(i, kind), make)
        for k in (2, 3, 4, 5):
            out[f"kcenter_{kind}_k{k}"] = _each(lambda i, kind=kind, k=k: f'SELECT t AS "table", c AS center FROM {i.kcenter("IE", kind, k)[0]}')
    return out
