"""Queries of scans, joins, graph patterns, planning and resources."""

from __future__ import annotations

from concurrent.futures import ThreadPoolExecutor
from functools import reduce

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..measures import q_error
from ..operators import joins
from ..operators.ids import decode_ids
from ..operators.labels import hash32
from ..plans import planner
from ..plans.algebra import Group, Pattern
from ..plans.execute import bindings, plan_table, run, run_many
from ..plans.parser import parse_query
from ..registry import query
from ..sources.mapping import relation_sql
from ..staging import materialise
from ..store import EncodedStore, Sizing, open_store
from .sqltext import ENC, RAW

U, UE = RAW["u"], ENC["u"]


def bgp_sql(patterns: list[str], select: list[str] | None = None, dataset: str = "u", tail: str = "") -> str:
    """DuckDB text of a pattern group: each predicate's rows come straight from the tables that hold them."""
    seen: dict[str, str] = {}
    where, tables, parts = [], [], []
    whole = False
    for k, text in enumerate(patterns):
        s, p, o = text.split(None, 2)
        if p.startswith("?"):
            tables.append(f"t t{k}")
            whole = True
        else:
            parts.append(f"r{k} AS (SELECT s, '{p}' AS p, o FROM ({relation_sql(dataset, p, None if o.startswith('?') else o)}))")
            tables.append(f"r{k} t{k}")
        for c, term in (("s", s), ("p", p), ("o", o)):
            ref = f"t{k}.{c}"
            if not term.startswith("?"):
                where += [f"{ref} = '{term}'"] if c != "p" else []
            elif term[1:] in seen:
                where.append(f"{ref} = {seen[term[1:]]}")
            else:
                seen[term[1:]] = ref
    names = select or list(seen)
    head = [RAW[dataset].removeprefix("WITH ")] * whole + parts
    return f"WITH {', '.join(head)} SELECT {', '.join(f'{seen[v]} AS {v}' for v in names)} FROM {', '.join(tables)} WHERE {' AND '.join(where) or 'true'}{tail}"


def _decoded(store, df):
    return decode_ids(df, store.ids(), df.columns)


def _constants_of(store, *texts: str) -> None:
    """Look the constants of several patterns up at once."""
    store.id_of(*dict.fromkeys(c for t in texts for c in Pattern.of(t).constants))


# scans: one for each shape of a pattern
SCANS = {
    "scan_s": "nation:3 ?p ?o", "scan_p": "?s segment ?o", "scan_o": '?s ?p "O"', "scan_sp": "order:7 includesPart ?o",
    "scan_po": "?s ofNation nation:2", "scan_so": "nation:3 ?p region:3", "scan_all": "?s ?p ?o",
}


def _scan(name: str, text: str):
    @query(bgp_sql([text]), name)
    def f(spark, sf_dir):
        st = open_store(spark, sf_dir)
        return _decoded(st, joins.scan_pattern(st, Pattern.of(text)))


for _n, _t in SCANS.items():
    _scan(_n, _t)


@query(U + " SELECT CAST(1 AS BIGINT) AS found FROM t WHERE s = 'nation:3' AND p = 'type' AND o = 'Nation'")
def scan_spo(spark, sf_dir):
    st = open_store(spark, sf_dir)
    return joins.scan_pattern(st, Pattern.of("nation:3 type Nation")).withColumnRenamed("_exists", "found")


@query(U + " SELECT s AS x FROM t WHERE p = 'ofNation' AND s = o")
def scan_repeated_var(spark, sf_dir):
    st = open_store(spark, sf_dir)
    return _decoded(st, joins.scan_pattern(st, Pattern.of("?x ofNation ?x")))


_CHOICES = [(b, v, planner.choose_permutation(Pattern.of(" ".join(f"c{c}" if c in b else f"?{c}" for c in "spo")), v if v not in b else None)) for b in ("", "s", "p", "o", "sp", "po", "so", "spo") for v in "spo"]


@query("SELECT * FROM (VALUES ('','s','sop'),('','p','pos'),('','o','ops'),('s','s','sop'),('s','p','spo'),('s','o','sop'),('p','s','pso'),('p','p','pos'),('p','o','pos'),('o','s','osp'),('o','p','ops'),('o','o','ops'),"
       "('sp','s','pso'),('sp','p','pso'),('sp','o','pso'),('po','s','ops'),('po','p','ops'),('po','o','ops'),('so','s','osp'),('so','p','osp'),('so','o','osp'),('spo','s','ops'),('spo','p','ops'),('spo','o','ops')) AS x(bound, join_var, perm)")
def permutation_choice(spark, sf_dir):
    return spark.createDataFrame(_CHOICES, "bound string, join_var string, perm string")


# joins
TWO = ["?o includesPart ?p", "?o shippedBy ?s"]
THREE = ["?o placedBy ?c", '?o status "F"', "?o priority ?r"]
FOUR = ["?o placedBy ?c", "?o status ?t", "?o priority ?r", "?o orderedOn ?d"]


def _joined(name: str, texts: list[str], make):
    @query(bgp_sql(texts), name)
    def f(spark, sf_dir):
        st = open_store(spark, sf_dir)
        out = make(st, [Pattern.of(t) for t in texts])
        return _decoded(st, out.select(*Group.of(*texts).variables))


def _central_or_far(central, far):
    """A join on one machine, or on the cluster if its inputs or its output are beyond the bounds."""
    try:
        return central()
    except joins.TooLarge:
        return far()


_joined("merge_join_2", TWO, lambda st, ps: joins.merge_join(st, ps, "o"))
_joined("merge_join_3", THREE, lambda st, ps: joins.merge_join(st, ps, "o"))
_joined("merge_join_4", FOUR, lambda st, ps: joins.merge_join(st, ps, "o"))
_joined("hash_join_2", TWO, joins.hash_join)
_joined("hash_join_bgp", ["?o includesPart ?p", "?o shippedBy ?s", "?s supplies ?p"], joins.hash_join)
_joined("broadcast_join_2", ["?c ofNation nation:2", "?o placedBy ?c"], lambda st, ps: joins.broadcast_join(st, ps[0], ps[1:], 100_000))
_joined("sort_merge_join_mixed", ["?c ofNation nation:4", "?o placedBy ?c", "?o includesPart ?p"], lambda st, ps: joins.sort_merge_join(st, [joins.merge_join(st, ps[:2], "c")], ps[2:], "o"))
_joined("sort_merge_join_two_intermediates", ["?c ofNation nation:4", "?o placedBy ?c", "?s ofNation nation:4", "?o shippedBy ?s"], lambda st, ps: joins.sort_merge_join(st, [joins.merge_join(st, ps[:2], "c"), joins.merge_join(st, ps[2:], "s")], [], "o"))
_joined("bind_join", ["?s ofNation nation:5", "?s supplies ?p"], lambda st, ps: joins.bind_join(st, joins.scan_pattern(st, ps[0]), ps[1], "s"))
_joined("region_merge_join", TWO, lambda st, ps: joins.region_merge_join(st, ps, "o"))
_joined("region_merge_join_mixed", ["?c ofNation nation:4", "?o placedBy ?c", "?o includesPart ?p"], lambda st, ps: joins.region_merge_join(st, [joins.region_merge_join(st, ps[:2], "c"), ps[2]], "o"))
_joined("central_join", ["?c ofNation nation:2", "?c segment ?g", "?c balance ?b"], lambda st, ps: _central_or_far(lambda: joins.central_join(st, ps, "c"), lambda: joins.region_merge_join(st, ps, "c")))
_joined("cross_component", ["?r type Region", "?n ofNation nation:1", "?n type Supplier"], lambda st, ps: bindings(st, Group(ps)))


@query(RAW["y"] + " SELECT d.s AS doc, q.o AS quality FROM t d LEFT JOIN t q ON q.s = d.s AND q.p = 'quality' WHERE d.p = 'type' AND d.o = 'Document'")
def optional_label(spark, sf_dir):
    return run(open_store(spark, sf_dir, "y"), parse_query("SELECT ?doc ?quality WHERE { ?doc a Document . OPTIONAL { ?doc quality ?quality } }"))


@query(RAW["y"] + " SELECT s AS doc FROM t WHERE p = 'type' AND o = 'Document' AND s NOT IN (SELECT s FROM t WHERE p = 'quality')")
def minus_labels(spark, sf_dir):
    return run(open_store(spark, sf_dir, "y"), parse_query("SELECT ?doc WHERE { ?doc a Document . MINUS { ?doc quality ?q } }"))


@query("SELECT DISTINCT concat('order:', o_orderkey) AS o FROM orders WHERE o_orderkey IN (SELECT l_orderkey FROM lineitem)")
def exists_orders(spark, sf_dir):
    return run(open_store(spark, sf_dir), parse_query("SELECT ?o WHERE { ?o a Order . FILTER EXISTS { ?o includesPart ?p } }"))


@query("SELECT DISTINCT concat('order:', o_orderkey) AS o FROM orders WHERE o_orderkey NOT IN (SELECT l_orderkey FROM lineitem)")
def not_exists_orders(spark, sf_dir):
    return run(open_store(spark, sf_dir), parse_query("SELECT ?o WHERE { ?o a Order . FILTER NOT EXISTS { ?o includesPart ?p } }"))


# graph patterns by the shapes of the university suite
BGPS = {
    "bgp_q1": ["?o includesPart part:0", "?o type Order"],
    "bgp_q2": ["?o includesPart ?p", "?o shippedBy ?s", "?s supplies ?p"],
    "bgp_q2n": ["?o placedBy ?c", "?c ofNation ?n", "?o shippedBy ?s", "?s ofNation ?n"],
    "bgp_q3": ['?p brand "Brand#2"', "?o includesPart ?p"],
    "bgp_q4": ["?s ofNation nation:15", "?s name ?n", "?s balance ?b", "?s type Supplier"],
    "bgp_q5": ["?c type Customer", "?c ofNation nation:2"],
    "bgp_q6": ["?o type Order"],
    "bgp_q7": ["?o placedBy customer:89", "?o includesPart ?p", "?p type Part"],
    "bgp_q8": ["?n inRegion region:0", "?c ofNation ?n", "?c type Customer", "?c name ?x", "?c segment ?g"],
    "bgp_q9": ["?o includesPart ?p", "?o shippedBy ?s", "?s supplies ?p", "?o type Order", "?p type Part", "?s type Supplier"],
    "bgp_q10": ["?o shippedBy supplier:1", '?o status "F"'],
    "bgp_q11": ["?n inRegion region:1", "?s ofNation ?n", "?s type Supplier"],
    "bgp_q13": ['?c segment "BUILDING"', "?o placedBy ?c"],
    "bgp_q14": ["?p type Part"],
    "bgp_long_chain": ["?n inRegion region:2", "?c ofNation ?n", "?o placedBy ?c", '?o status "F"', "?o includesPart ?p", "?p size ?z", "?o shippedBy ?s", "?s ofNation nation:7"],
}


def _bgp(name: str, texts: list[str], dataset: str = "u", select: list[str] | None = None):
    @query(bgp_sql(texts, select, dataset), name)
    def f(spark, sf_dir):
        g = Group.of(*texts)
        g.select = select or []
        return run(open_store(spark, sf_dir, dataset), g)


for _n, _t in BGPS.items():
    _bgp(_n, _t)
def _bgp_static(name: str, texts: list[str]):
    @query(bgp_sql(texts), name)
    def f(spark, sf_dir):
        return run(open_store(spark, sf_dir), Group.of(*texts), adaptive=False)


for _n in ("bgp_q2", "bgp_q8", "bgp_long_chain"):
    _bgp_static(_n + "_static", BGPS[_n])
_bgp("bgp_y_links", ["?a linksTo ?x", "?b linksTo ?x", "?a type Page", "?b type Page"], "y")
_bgp("bgp_y_turns", ["?t inConversation ?c", '?t role "user"', "?t position ?k"], "y")


def number(label):
    """The numeric value of a literal, null for anything else."""
    return F.expr(f"try_cast(trim(BOTH '\"' FROM {label}) AS decimal(18,2))")


@query(U + " SELECT t1.s AS s, t2.o AS b FROM t t0, t t1, t t2 WHERE t0.p = 'inRegion' AND t0.o = 'region:3' AND t1.p = 'ofNation' AND t1.o = t0.s AND t2.s = t1.s AND t2.p = 'balance' AND t1.s LIKE 'supplier:%' AND CAST(trim(t2.o, '\"') AS DECIMAL(18,2)) > 4000")
def bgp_q12(spark, sf_dir):
    """Numbers are compared as numbers: ids follow frequency, not value."""
    g = Group.of("?n inRegion region:3", "?s ofNation ?n", "?s type Supplier", "?s balance ?b")
    g.select = ["s", "b"]
    return run(open_store(spark, sf_dir), g).filter(number("b") > 4000)


@query(RAW["y"] + " SELECT a.o AS lang, b.o AS source, count(*) * count(*) AS n_pairs FROM t a JOIN t b ON a.s = b.s AND a.p = 'lang' AND b.p = 'source' GROUP BY 1, 2")
def bgp_y_docs(spark, sf_dir):
    """Pairs of documents in the same language and source, counted by groups rather than made."""
    g = Group.of("?d lang ?lang", "?d source ?source")
    g.select = ["lang", "source"]
    return run(open_store(spark, sf_dir, "y"), g).groupBy("lang", "source").agg((F.count(F.lit(1)) * F.count(F.lit(1))).alias("n_pairs"))


@query("SELECT concat('order:', o_orderkey) AS o, concat('customer:', o_custkey) AS c, concat('nation:', c_nationkey) AS n, concat('supplier:', l_suppkey) AS s FROM orders JOIN customer ON c_custkey = o_custkey JOIN (SELECT DISTINCT l_orderkey, l_suppkey FROM lineitem) l ON l_orderkey = o_orderkey JOIN supplier ON s_suppkey = l_suppkey AND s_nationkey = c_nationkey")
def bgp_q2n_relational(spark, sf_dir):
    """The square through the nation against plain joins of the tables it came from."""
    return run(open_store(spark, sf_dir), Group.of(*BGPS["bgp_q2n"]))


# estimates, costs and plans
_CARD = [("?s type Order", "SELECT count(*) FROM t WHERE p = 'type' AND o = 'Order'"), ("?s includesPart ?o", "SELECT count(*) FROM t WHERE p = 'includesPart'"), ("nation:3 ?p ?o", "SELECT count(*) FROM t WHERE s = 'nation:3'"), ("order:7 includesPart ?o", "SELECT count(*) FROM t WHERE s = 'order:7' AND p = 'includesPart'"), ("?s ?p nation:2", "SELECT count(*) FROM t WHERE o = 'nation:2'"), ("nation:3 type Nation", "SELECT count(*) FROM t WHERE s = 'nation:3' AND p = 'type' AND o = 'Nation'"), ("?s ?p ?o", "SELECT count(*) FROM t"), ("?s no:where ?o", "SELECT 0")]


@query(U + " " + " UNION ALL ".join(f"SELECT '{p}' AS pattern, CAST(({q}) AS BIGINT) AS n" for p, q in _CARD))
def pattern_cardinalities(spark, sf_dir):
    st = open_store(spark, sf_dir)
    _constants_of(st, *(p for p, _ in _CARD))
    return spark.createDataFrame([(p, int(planner.measured(st, Pattern.of(p))[0])) for p, _ in _CARD], "pattern string, n long")


_BIND = [("?s includesPart ?o", "s"), ("?s includesPart ?o", "o"), ("?s type Order", "s"), ("nation:3 ?p ?o", "p"), ("?s ?p nation:2", "s"), ("?s ?p ?o", "p")]


@query(U + " " + " UNION ALL ".join(f"SELECT '{p}' AS pattern, '{v}' AS var, CAST((SELECT count(DISTINCT {v}) FROM t WHERE " + (" AND ".join(f"{c} = '{x}'" for c, x in zip("spo", p.split(None, 2)) if not x.startswith("?")) or "true") + ") AS BIGINT) AS n" for p, v in _BIND))
def join_bindings(spark, sf_dir):
    st = open_store(spark, sf_dir)
    _constants_of(st, *(p for p, _ in _BIND))
    return spark.createDataFrame([(p, v, int(planner.measured(st, Pattern.of(p))[1][v])) for p, v in _BIND], "pattern string, var string, n long")


_ESTIMATED = {"bgp_q1": "o", "bgp_q3": "p", "bgp_q5": "c", "bgp_q10": "o", "bgp_q13": "c"}


def _estimate_sql(name: str, var: str) -> str:
    """Product of both sizes over the larger number of bindings, beside the true size."""
    sides = []
    for text in BGPS[name]:
        s, p, o = text.split(None, 2)
        sides.append((relation_sql("u", p, None if o.startswith("?") else o), "s" if s == f"?{var}" else "o"))
    (a, x), (b, y) = sides
    return f"""SELECT '{name}' AS query, CAST(na * nb AS DOUBLE) / greatest(da, db, 1) AS estimate, actual FROM (SELECT count(*) AS na, count(DISTINCT {x}) AS da FROM ({a})), (SELECT count(*) AS nb, count(DISTINCT {y}) AS db FROM ({b})),
(SELECT count(*) AS actual FROM ({a}) a JOIN ({b}) b ON a.{x} = b.{y})"""


@query("WITH e AS (" + " UNION ALL ".join(_estimate_sql(n, v) for n, v in _ESTIMATED.items()) + ") SELECT query, estimate, actual, greatest(greatest(estimate, 1) / greatest(actual, 1), greatest(actual, 1) / greatest(estimate, 1)) AS q_error FROM e")
def join_size_estimates(spark, sf_dir):
    """Estimated and true rows of two-pattern joins with the larger-over-smaller ratio."""
    st = open_store(spark, sf_dir)
    rows = []
    for name in _ESTIMATED:
        ps = [Pattern.of(t) for t in BGPS[name]]
        a, b = (planner.lookup(st, p) for p in ps)
        est = planner.join_cardinality(a, b, [v for v in a.variables if v in b.variables])
        act = bindings(st, Group(ps)).count()
        rows.append((name, float(est), act, max(max(est, 1) / max(act, 1), max(act, 1) / max(est, 1))))
    return spark.createDataFrame(rows, "query string, estimate double, actual long, q_error double")


# decisions over real joins: the sizes come from the stored statistics on one side and from counts on the other
_DECIDED = {**_ESTIMATED, "merge_two": "o", "links": "s"}
_PAIRS = {**{n: BGPS[n] for n in _ESTIMATED}, "merge_two": TWO, "links": ["?o shippedBy ?s", "?s supplies ?p"]}


def _decided_sql(tail: str) -> str:
    """Sizes, bindings and regions of both inputs of each join, and the cost formulas with the defaults written out."""
    from .loading import _cuts

    sides = []
    for name, texts in _PAIRS.items():
        for k, text in enumerate(texts):
            s, p, o = text.split(None, 2)
            rel = relation_sql("u", p, None if o.startswith("?") else o)
            binds = "greatest(count(DISTINCT s), count(DISTINCT o))" if o.startswith("?") else "count(*)"
            where = f"x.k1 = (SELECT id FROM ids WHERE label = '{p}')" if o.startswith("?") else f"x.k1 = (SELECT id FROM ids WHERE label = '{o}') AND x.k2 = (SELECT id FROM ids WHERE label = '{p}')"
            perm = "pos" if o.startswith("?") else "ops"
            sides.append(f"SELECT '{name}' AS query, {k} AS k, count(*) AS n, {binds} AS b, (SELECT count(DISTINCT region_id) FROM placed_{perm} x WHERE {where}) AS g FROM ({rel})")
    return UE + _cuts("pos") + _cuts("ops") + ", side AS (" + " UNION ALL ".join(sides) + """),
j AS (SELECT query, CAST(sum(n) AS BIGINT) AS total, max(b) AS most, greatest(1, max(g)) AS tasks FROM side GROUP BY query),
d AS (SELECT *, CAST(greatest(1, least(60, most // 100)) AS INTEGER) AS threads FROM j),
c AS (SELECT *, 0.05 * 2 + total * CAST(2e-6 AS DOUBLE) / threads AS central, 2.0 + total * CAST(2e-6 AS DOUBLE) / tasks AS distributed FROM d) """ + tail


def _decided(spark, sf_dir) -> list[tuple]:
    st = open_store(spark, sf_dir)
    rows = []
    for name, texts in _PAIRS.items():
        ins = [planner.lookup(st, Pattern.of(t)) for t in texts]
        algorithm = planner.choose_algorithm(ins)
        most = int(max(max(i.bindings.values()) for i in ins))
        costs = [round(planner.join_cost(ins, algorithm, place), 9) for place in ("central", "distributed")]
        rows.append((name, int(sum(i.rows for i in ins)), most, planner.threads(most), planner.map_tasks(ins), *costs, algorithm, planner.choose_place(ins, algorithm)))
    return rows


_DECIDED_SCHEMA = "query string, total long, most long, threads int, tasks int, central double, distributed double, algorithm string, place string"


def _decisions(spark, sf_dir):
    return spark.createDataFrame(_decided(spark, sf_dir), _DECIDED_SCHEMA)


@query(_decided_sql("SELECT query, total, CAST(tasks AS INTEGER) AS tasks, round(CAST(central AS DOUBLE), 9) AS central, round(CAST(distributed AS DOUBLE), 9) AS distributed FROM c"))
def join_costs(spark, sf_dir):
    """Modelled seconds of joins on one machine and on the cluster."""
    return _decisions(spark, sf_dir).select("query", "total", "tasks", "central", "distributed")


@query(_decided_sql("SELECT query, CASE WHEN total > 200000 OR distributed < central THEN 'distributed' ELSE 'central' END AS place FROM c"))
def join_placement(spark, sf_dir):
    """Where each join runs."""
    return _decisions(spark, sf_dir).select("query", "place")


@query(_decided_sql("SELECT query, most, threads FROM c"))
def thread_counts(spark, sf_dir):
    """Threads of each join on one machine, by the larger number of bindings."""
    return _decisions(spark, sf_dir).select("query", "most", "threads")


@query("SELECT query, CAST(k AS INTEGER) AS k, CASE WHEN k = 0 THEN 'merge' ELSE 'sort-merge' END AS algorithm FROM (SELECT unnest(['bgp_q8', 'bgp_long_chain']) AS query), (SELECT unnest([0, 1]) AS k)")
def join_algorithm(spark, sf_dir):
    """First a merge of ordered scans, then a sort-merge with the intermediate result."""
    st = open_store(spark, sf_dir)
    rows = []
    for name in ("bgp_q8", "bgp_long_chain"):
        first, second = plan_table(st, name, Group.of(*BGPS[name]))[:2]
        rows += [(name, 0, first[4]), (name, 1, next(r[4] for r in [second, *plan_table(st, name, Group.of(*BGPS[name]))[2:]] if "(" in r[3]))]
    return spark.createDataFrame(rows, "query string, k int, algorithm string")


@query("SELECT query, n FROM (" + " UNION ALL ".join(f"SELECT '{n}' AS query, (SELECT count(*) FROM ({bgp_sql(BGPS[n])})) AS n" for n in ("bgp_q1", "bgp_q4", "bgp_q8", "bgp_q10")) + ")")
def several_users(spark, sf_dir):
    """Rows of four queries that run at once, each in a pool of its own with its share of slots."""
    st = open_store(spark, sf_dir)
    names = ("bgp_q1", "bgp_q4", "bgp_q8", "bgp_q10")
    found = run_many(st, [Group.of(*BGPS[n]) for n in names])
    return reduce(DataFrame.unionAll, (df.agg(F.lit(n).alias("query"), F.count(F.lit(1)).alias("n")) for n, df in zip(names, found)))


@query()
def plan_steps(spark, sf_dir):
    """Variable, inputs, algorithm, place and resources of every join of the query suite."""
    st = open_store(spark, sf_dir)
    rows = [r for name, texts in BGPS.items() for r in plan_table(st, name, Group.of(*texts))]
    return spark.createDataFrame(rows, "query string, step int, variable string, inputs string, algorithm string, place string, resources int")


_HIST = UE.replace("WITH ", "WITH RECURSIVE ", 1) + """, h AS (SELECT e.o AS k, count(*) AS n FROM enc e JOIN ids i ON i.id = e.p WHERE i.label = 'ofNation' GROUP BY 1),
r AS (SELECT k, n, row_number() OVER (ORDER BY k) AS i, sum(n) OVER () AS total, sum(n) OVER (ORDER BY k) AS upto FROM h),
walk AS (
  SELECT i, k, n, total, upto, 0 AS part, n AS load, n >= ceil(total / 4.0) AND total - upto >= 100 AS closes FROM r WHERE i = 1
  UNION ALL SELECT r.i, r.k, r.n, r.total, r.upto, CASE WHEN w.closes THEN w.part + 1 ELSE w.part END, CASE WHEN w.closes THEN r.n ELSE w.load + r.n END,
    (CASE WHEN w.closes THEN r.n ELSE w.load + r.n END) >= ceil(r.total / 4.0) AND r.total - r.upto >= 100 AND (CASE WHEN w.closes THEN w.part + 1 ELSE w.part END) < 3
  FROM walk w JOIN r ON r.i = w.i + 1)
SELECT part, min(k) AS first_key, max(k) AS last_key, CAST(sum(n) AS BIGINT) AS load FROM walk GROUP BY part"""


@query(_HIST)
def key_space_split(spark, sf_dir):
    """The engine's greedy ranges of a variable's histogram for four threads of at least a hundred bindings."""
    st = open_store(spark, sf_dir)
    hist = joins.scan_pattern(st, Pattern.of("?x ofNation ?n"), "n").groupBy("n").agg(F.count(F.lit(1)).alias("c"))
    rows = sorted((r["n"], r["c"]) for r in hist.collect())  # one for each nation
    found = planner.split_key_space(rows, 4, 100)
    return spark.createDataFrame([(k, *x) for k, x in enumerate(found)], "part int, first_key long, last_key long, load long")


_SLOTS = """WITH a AS (SELECT o_orderstatus AS scenario, o_orderpriority AS priority, 1 + count(*) FILTER (WHERE o_totalprice >= 100000) // 100 AS asked FROM orders WHERE o_orderstatus IS NOT NULL AND o_orderpriority IS NOT NULL GROUP BY 1, 2),
b AS (SELECT *, sum(asked) OVER w AS total, row_number() OVER (PARTITION BY scenario ORDER BY priority) - 1 AS k FROM a WINDOW w AS (PARTITION BY scenario)),
c AS (SELECT *, CASE WHEN total <= 40 THEN asked ELSE greatest(1, 40 * asked // total) END::BIGINT AS least, (40 * asked) % total AS part FROM b),
d AS (SELECT *, CASE WHEN total <= 40 THEN 0 ELSE 40 - sum(least) OVER (PARTITION BY scenario) END AS rest FROM c),
more AS (SELECT scenario, k, row_number() OVER (PARTITION BY scenario ORDER BY part DESC, k) <= rest AS one FROM d WHERE least < asked),
units AS (SELECT scenario, k, rest, unnest(range(2, least + 1)) AS level FROM d),
less AS (SELECT scenario, k, count(*) AS n FROM (SELECT *, row_number() OVER (PARTITION BY scenario ORDER BY level DESC, k) AS i FROM units) WHERE i <= -rest GROUP BY 1, 2)
SELECT scenario, CAST(k AS INTEGER) AS join_no, asked, CAST(least + CASE WHEN more.one THEN 1 ELSE 0 END - coalesce(less.n, 0) AS BIGINT) AS given FROM d LEFT JOIN more USING (scenario, k) LEFT JOIN less USING (scenario, k)"""


@query(_SLOTS)
def slot_allotment(spark, sf_dir):
    """Shares of forty slots for the orders of each status: each priority asks for one, and one more for every hundred dear orders."""
    found = spark.read.parquet(f"{sf_dir}/orders.parquet").filter("o_orderstatus is not null and o_orderpriority is not null").groupBy("o_orderstatus", "o_orderpriority").agg((1 + F.floor(F.count_if(F.col("o_totalprice") >= 100_000) / 100)).cast("long").alias("asked"))
    asks: dict[str, list[int]] = {}
    for r in sorted(found.collect()):  # one for each status and priority
        asks.setdefault(r["o_orderstatus"], []).append(r["asked"])
    rows = [(name, k, a, g) for name, ask in asks.items() for k, (a, g) in enumerate(zip(ask, planner.allot_slots(ask, 40)))]
    return spark.createDataFrame(rows, "scenario string, join_no int, asked long, given long")


@query("SELECT CAST(2.0 AS DOUBLE) AS startup_s, CAST(500000.0 AS DOUBLE) AS rows_per_s, CAST(10000000 AS BIGINT) AS region_rows")
def region_sizing(spark, sf_dir):
    return spark.createDataFrame([(2.0, 500_000.0, planner.region_rows(2.0, 500_000.0))], "startup_s double, rows_per_s double, region_rows long")


def _region_sql(texts: list[str]) -> str:
    """Regions that hold each relation's range in its order by subject: from the twin of the cuts."""
    from .loading import _cuts

    each = " UNION ALL ".join(f"SELECT '{t}' AS pattern, CAST(count(DISTINCT region_id) AS INTEGER) AS regions, count(*) AS n FROM placed_pos x JOIN ids i ON i.id = x.k1 WHERE i.label = '{t.split()[1]}'" for t in texts)
    return UE + _cuts("pos") + f", q AS ({each})"


@query(_region_sql(BGPS["bgp_q2"]) + " SELECT pattern, regions FROM q")
def region_counts(spark, sf_dir):
    """Regions that each input of the triangle query spans."""
    st = open_store(spark, sf_dir)
    return spark.createDataFrame([(t, planner.lookup(st, Pattern.of(t)).regions) for t in BGPS["bgp_q2"]], "pattern string, regions int")


@query(_region_sql(BGPS["bgp_q2"]) + " SELECT pattern, regions, max(regions) OVER () AS map_tasks FROM q ORDER BY regions DESC, n DESC, pattern LIMIT 1")
def largest_scan(spark, sf_dir):
    """The input over most regions, whose order the join takes over, and its tasks."""
    st = open_store(spark, sf_dir)
    ins = sorted((planner.lookup(st, Pattern.of(t)) for t in BGPS["bgp_q2"]), key=lambda i: (-i.regions, -i.rows, " ".join(i.pattern.at(c).text for c in "spo")))
    return spark.createDataFrame([(" ".join(ins[0].pattern.at(c).text for c in "spo"), ins[0].regions, planner.map_tasks(ins))], "pattern string, regions int, map_tasks int")


@query()
def executed_steps(spark, sf_dir):
    """The joins of the query suite as they ran: algorithm, place and resources chosen, estimated and true rows, q-error."""
    st = open_store(spark, sf_dir).orders(("pos", "pso"))  # every pattern with a bound predicate is scanned in one of them
    _constants_of(st, *(t for texts in BGPS.values() for t in texts))
    rows = []
    for name, texts in BGPS.items():
        steps: list[planner.JoinStep] = []
        bindings(st, Group.of(*texts), steps=steps)
        rows += [(name, k, ",".join(s.variables), " ".join(s.inputs), s.algorithm, s.place, s.resources, float(s.estimate), s.rows) for k, s in enumerate(steps)]
    return spark.createDataFrame(rows, "query string, step int, variable string, inputs string, algorithm string, place string, resources int, estimate double, rows long")


@query()
def estimate_quality(spark, sf_dir):
    """Geometric mean of the larger over the smaller of estimated and true rows, for each query's joins."""
    return executed_steps(spark, sf_dir).groupBy("query").agg(q_error("estimate", F.col("rows").cast("double")).alias("q_error"))


# the resource experiment: one relation against samples of itself, each stored as an index of its own
STEPS = (10, 25, 50, 100, 200, 300, 400, 500)
BUCKETS = 1_000_000
_INC = UE + """, inc AS (SELECT e.s, e.o, CAST('0x' || substr(md5(concat(e.s, '|', e.o)), 1, 8) AS BIGINT) % 1000000 AS h, CAST('0x' || substr(md5(concat('fixed|', e.s, '|', e.o)), 1, 8) AS BIGINT) % 1000000 AS f
  FROM enc e JOIN ids i ON i.id = e.p WHERE i.label = 'includesPart'), fix AS (SELECT count(*) AS n, count(DISTINCT s) AS keys FROM inc WHERE f < 25000000 // 515)"""
_SWEEP = " UNION ALL ".join(f"SELECT {k} AS step, count(*) AS sample_rows, count(DISTINCT s) AS sample_keys FROM inc WHERE h < {k * BUCKETS // 515}" for k in STEPS)
_ELASTIC = _INC + f", sw AS ({_SWEEP}), r AS (SELECT sw.*, n AS fixed_rows, keys AS fixed_keys, CAST(ceil(n / 4.0) AS BIGINT) AS region_rows FROM sw, fix)"
_PATTERN = "?s includesPart ?o"
_KEPT: dict[tuple, object] = {}


def relation(spark, sf_dir):
    """(s, p, o, h, f): the many-to-many relation as ids, with two hashes that sample it independently."""
    st = open_store(spark, sf_dir)
    p = st.id_of("includesPart")["includesPart"]
    rows = joins.scan_pattern(st, Pattern.of(_PATTERN)).select("s", F.lit(p).cast("long").alias("p"), "o")
    return rows.select("*", (hash32(F.concat_ws("|", "s", "o")) % BUCKETS).alias("h"), (hash32(F.concat_ws("|", F.lit("fixed"), "s", "o")) % BUCKETS).alias("f"))


def elastic_stores(spark, sf_dir):
    """The fixed relation, and for each step the sample, as stores of their own; four regions hold the fixed one."""

    def make():
        parent = open_store(spark, sf_dir)
        rel = materialise(relation(spark, sf_dir), "relation")
        fixed = rel.filter(F.col("f") < 25_000_000 // 515).select("s", "p", "o")
        sizing = Sizing(region_rows=max(1, -(-fixed.count() // 4)), least_regions=1)
        sample = {k: EncodedStore(parent, rel.filter(F.col("h") < k * BUCKETS // 515).select("s", "p", "o"), sizing) for k in STEPS}
        return EncodedStore(parent, fixed, sizing), sample

    key = (spark.sparkContext.applicationId, sf_dir)
    if key not in _KEPT:
        _KEPT[key] = make()
    return _KEPT[key]


def elastic_plan(spark, sf_dir) -> list[tuple]:
    """(step, rows of the sample, of the fixed relation, keys, threads, tasks) as the planner has them from the stored manifests and statistics."""
    fixed, samples = elastic_stores(spark, sf_dir)
    p = Pattern.of(_PATTERN)
    p_id = open_store(spark, sf_dir).id_of("includesPart")
    for st in (fixed, *samples.values()):
        st._once("terms", dict).update(p_id)
    with ThreadPoolExecutor(len(samples) + 1) as pool:  # the stores are built side by side
        a, *found = pool.map(lambda st: planner.lookup(st, p), (fixed, *samples.values()))
    out = []
    for k, b in zip(samples, found):
        most = int(max(a.bindings["s"], b.bindings["s"]))
        out.append((k, int(b.rows), int(a.rows), int(b.bindings["s"]), most, planner.threads(most), planner.map_tasks([a, b])))
    return out


def _elastic(spark, sf_dir):
    return spark.createDataFrame(elastic_plan(spark, sf_dir), "step int, sample_rows long, fixed_rows long, sample_keys long, most long, threads long, map_tasks long")


_TASKS = "CAST(ceil(CAST(greatest(sample_rows, fixed_rows) AS DOUBLE) / region_rows) AS BIGINT)"
_THREADS = "CAST(greatest(1, least(60, greatest(sample_keys, fixed_keys) // 100)) AS BIGINT)"


@query(_ELASTIC + f" SELECT step, sample_rows, fixed_rows, {_TASKS} AS map_tasks FROM r")
def elastic_tasks(spark, sf_dir):
    """Map tasks of the distributed join, by the regions of the stored indexes: flat at four, then in proportion to the sample."""
    return _elastic(spark, sf_dir).select("step", "sample_rows", "fixed_rows", "map_tasks")


@query(_ELASTIC + f" SELECT step, sample_keys, {_THREADS} AS threads FROM r")
def elastic_threads(spark, sf_dir):
    """Threads of the central join, by the stored statistics: one for each hundred bindings of the larger input, sixty at most."""
    return _elastic(spark, sf_dir).select("step", "sample_keys", "threads")


@query(_ELASTIC + f" SELECT step, sample_rows, {_THREADS} AS threads, {_TASKS} AS map_tasks FROM r")
def elastic_resources(spark, sf_dir):
    return _elastic(spark, sf_dir).select("step", "sample_rows", "threads", "map_tasks")


@query(_ELASTIC + f" SELECT step, {_THREADS} BETWEEN 1 AND 60 AND ({_THREADS} = 1 OR greatest(sample_keys, fixed_keys) / {_THREADS} >= 100) AS within_rule FROM r")
def elastic_rule_check(spark, sf_dir):
    return _elastic(spark, sf_dir).select("step", (F.col("threads").between(1, 60) & ((F.col("threads") == 1) | (F.col("most") / F.col("threads") >= 100))).alias("within_rule"))


_JOINED = _INC + " SELECT step, count(*) AS joined FROM (SELECT unnest([" + ", ".join(map(str, STEPS)) + "]) AS step) x, inc a JOIN inc b ON a.s = b.s WHERE a.f < 25000000 // 515 AND b.h < step * 1000000 // 515 GROUP BY step"


def _elastic_join(spark, sf_dir, join):
    fixed, samples = elastic_stores(spark, sf_dir)
    with ThreadPoolExecutor(len(samples) + 1) as pool:  # the orders that the joins scan, side by side
        list(pool.map(lambda st: st.region_list("pso"), (fixed, *samples.values())))
    return reduce(DataFrame.unionAll, (join(k, fixed, st).agg(F.lit(k).alias("step"), F.count(F.lit(1)).alias("joined")) for k, st in samples.items()))


@query(_JOINED)
def elastic_join_rows(spark, sf_dir):
    """Rows of the join of the fixed relation with each sample, over the regions of the larger of the two."""
    return _elastic_join(spark, sf_dir, lambda k, fixed, st: _elastic_far(fixed, st))


def _elastic_far(fixed, st):
    p, q = Pattern.of("?s includesPart ?a"), Pattern.of("?s includesPart ?b")
    big, small = (st, fixed) if len(st.region_list("pso")) >= len(fixed.region_list("pso")) else (fixed, st)
    return joins.region_merge_join(big, [p, joins.scan_pattern(small, q, "s")], "s", 0)


@query(_JOINED)
def elastic_join_central(spark, sf_dir):
    """The same joins on one machine, with the threads that the planner asks for; those beyond its bounds go to the cluster."""
    limits = planner.Limits(central_rows=5_000_000, central_output=20_000_000)
    rows = elastic_plan(spark, sf_dir)
    plan = {r[0]: r[5] for r in rows}
    brought = []  # the fixed relation, once for all steps

    def central(k, fixed, st):
        if max(r[1] for r in rows if r[0] == k) > limits.central_rows:  # known before anything is brought over
            raise joins.TooLarge(f"the sample of step {k} has more than {limits.central_rows} rows")
        if not brought:
            brought.append(joins.scan_pattern(fixed, Pattern.of("?s includesPart ?a"), "s").limit(limits.central_rows + 1).toArrow())
        table = joins.central_table(st, [brought[0], joins.scan_pattern(st, Pattern.of("?s includesPart ?b"), "s")], "s", limits, plan[k])
        return spark.createDataFrame(table)

    return _elastic_join(spark, sf_dir, lambda k, fixed, st: _central_or_far(lambda: central(k, fixed, st), lambda: _elastic_far(fixed, st)))


@query(U + " , f AS (SELECT count(*) AS n FROM t WHERE p = 'includesPart'), g AS (SELECT count(*) AS n FROM t WHERE p = 'shippedBy') SELECT CAST(ceil(greatest(f.n, g.n) / 724.0) AS BIGINT) AS map_tasks FROM f, g")
def map_tasks(spark, sf_dir):
    """Tasks if regions hold 724 rows: those of the larger relation."""
    st = open_store(spark, sf_dir)
    a, b = (planner.lookup(st, Pattern.of(t)).rows for t in TWO)
    return spark.createDataFrame([(-(-int(max(a, b)) // 724),)], "map_tasks long")


@query(U + " SELECT t0.s AS o, t0.o AS p FROM t t0 WHERE t0.p = 'includesPart' AND t0.s IN (SELECT s FROM t WHERE p = 'shippedBy' AND o = 'supplier:1')")
def adaptive_semijoin(spark, sf_dir):
    """A query run join by join, each planned anew from the true size of the last result."""
    st = open_store(spark, sf_dir)
    out = bindings(st, Group.of("?o shippedBy supplier:1", "?o includesPart ?p", "?p type Part"))
    return decode_ids(out.select("o", "p"), st.ids(), ["o", "p"])


#: A query for each customer, in three forms by its key; written for Spark and DuckDB alike.
_BALANCE = "CAST(CAST(c_acctbal AS DECIMAL(18,2)) AS {text})"
_TEXT = """CASE c_custkey % 3
 WHEN 0 THEN concat('PREFIX x: <urn:> SELECT ?s ?n WHERE {{ ?s x:ofNation x:nation:', c_nationkey, ' ; x:name ?n ; a Customer . }}')
 WHEN 1 THEN concat('SELECT * WHERE {{ customer:', c_custkey, ' segment ?p , "', c_mktsegment, '" . }}')
 ELSE concat('ASK {{ customer:', c_custkey, ' name "', c_name, '" ; balance "', {balance}, '" }}') END"""
_PARSED = [
    (0, 0, "'?s'", "'ofNation'", "concat('nation:', c_nationkey)"), (0, 1, "'?s'", "'name'", "'?n'"), (0, 2, "'?s'", "'type'", "'Customer'"),
    (1, 0, "concat('customer:', c_custkey)", "'segment'", "'?p'"), (1, 1, "concat('customer:', c_custkey)", "'segment'", "concat('\"', c_mktsegment, '\"')"),
    (2, 0, "concat('customer:', c_custkey)", "'name'", "concat('\"', c_name, '\"')"), (2, 1, "concat('customer:', c_custkey)", "'balance'", "concat('\"', " + _BALANCE.format(text="VARCHAR") + ", '\"')"),
]


@query(" UNION ALL ".join(f"SELECT c_custkey, CAST({k} AS INTEGER) AS no, {s} AS s, {p} AS p, {o} AS o FROM customer WHERE c_custkey % 3 = {form} AND c_nationkey IS NOT NULL AND c_mktsegment IS NOT NULL AND c_name IS NOT NULL AND c_acctbal IS NOT NULL" for form, k, s, p, o in _PARSED))
def parsed_patterns(spark, sf_dir):
    """Patterns of a query for each customer, as the parser reads its text."""
    texts = spark.read.parquet(f"{sf_dir}/customer.parquet").na.drop(subset=["c_nationkey", "c_mktsegment", "c_name", "c_acctbal"]).select("c_custkey", F.expr(_TEXT.format(balance=_BALANCE.format(text="STRING"))).alias("text"))

    def run(batches):
        for batch in batches:
            rows = [(key, k, p.s.text, p.p.text, p.o.text) for key, text in zip(*(c.to_pylist() for c in batch.columns)) for k, p in enumerate(parse_query(text).patterns)]
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows) if rows else [()] * 5, (pa.int64(), pa.int32(), *[pa.string()] * 3))], names=["c_custkey", "no", "s", "p", "o"])

    return texts.mapInArrow(run, "c_custkey long, no int, s string, p string, o string")
