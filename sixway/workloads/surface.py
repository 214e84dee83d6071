"""Queries of the query-language surface: filters, projections, aggregates, windows, sorts, set operations, functions, paths."""

from __future__ import annotations

from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ..operators import joins
from ..operators.ids import decode_ids
from ..operators.stats import grouping_sets
from ..plans.algebra import Group, Pattern
from ..plans.execute import run
from ..plans.parser import parse_query
from ..registry import query
from ..sources.mapping import triples
from ..store import open_store
from .answers import bgp_sql, number
from .loading import _cuts
from .sqltext import ENC, IDS, RAW

U, UE, UI, Y = RAW["u"], ENC["u"], IDS["u"], RAW["y"]
NUM = "CAST(trim({x}, '\"') AS DECIMAL(18,2))"


def _u(sf, spark, *lines: str, select: list[str] | None = None, dataset: str = "u"):
    g = Group.of(*lines)
    g.select = select or []
    return run(open_store(spark, sf, dataset), g)


def date(label: str):
    """The day of a literal, null for anything else: a filter may meet labels of every kind."""
    return F.expr(f"try_cast(trim(BOTH '\"' FROM {label}) AS date)")


def _num(x: str) -> str:
    return NUM.format(x=x)


# filters and projections; order comparisons are made on typed values, never on ids
@query(bgp_sql(["?s type Supplier", "?s balance ?b"], ["s", "b"], tail=f" AND {_num('t1.o')} > 5000"))
def filter_numeric(spark, sf_dir):
    return _u(sf_dir, spark, "?s type Supplier", "?s balance ?b").filter(number("b") > 5000)


@query(bgp_sql(["?o orderedOn ?d"], tail=" AND CAST(trim(t0.o, '\"') AS DATE) BETWEEN DATE '1998-01-01' AND DATE '1998-12-31'"))
def filter_date_range(spark, sf_dir):
    day = date("d")
    return _u(sf_dir, spark, "?o orderedOn ?d").filter(day.between("1998-01-01", "1998-12-31"))


@query(bgp_sql(["?p type Part", "?p name ?n"], tail=" AND regexp_matches(t1.o, 'ring\"$')"))
def filter_regex(spark, sf_dir):
    return _u(sf_dir, spark, "?p type Part", "?p name ?n").filter(F.col("n").rlike('ring"$'))


@query(bgp_sql(["?o priority ?r"], tail=" AND t0.o IN ('\"1-URGENT\"', '\"2-HIGH\"')"))
def filter_in(spark, sf_dir):
    st = open_store(spark, sf_dir)
    ids = list(st.id_of('"1-URGENT"', '"2-HIGH"').values())
    found = joins.scan_pattern(st, Pattern.of("?o priority ?r"), "r").filter(F.col("r").isin(ids))
    return decode_ids(found, st.ids(), ["o", "r"])


@query(Y + " SELECT s AS doc FROM t WHERE p = 'type' AND o = 'Document' AND s NOT IN (SELECT s FROM t WHERE p = 'quality')")
def filter_bound(spark, sf_dir):
    g = parse_query("SELECT ?doc ?q WHERE { ?doc a Document . OPTIONAL { ?doc quality ?q } }")
    return run(open_store(spark, sf_dir, "y"), g).filter("q IS NULL").select("doc")


@query(U + " SELECT count(*) AS n FROM t a JOIN t b ON a.o = b.o AND a.s <> b.s WHERE a.p = 'placedBy' AND b.p = 'placedBy'")
def filter_not_equal_vars(spark, sf_dir):
    """Ordered pairs of different orders of one customer, as ids."""
    st = open_store(spark, sf_dir)
    a = joins.scan_pattern(st, Pattern.of("?a placedBy ?c"), "c")
    b = joins.scan_pattern(st, Pattern.of("?b placedBy ?c"), "c")
    return a.join(b, "c").filter("a <> b").agg(F.count(F.lit(1)).alias("n"))


@query(bgp_sql(["?o status ?t", "?o priority ?r"], tail=" AND t0.o = '\"F\"' AND (t1.o LIKE '\"1%' OR t1.o LIKE '\"2%') AND NOT t1.o = '\"2-HIGH\"'"))
def filter_logic(spark, sf_dir):
    f = (F.col("t") == '"F"') & (F.col("r").startswith('"1') | F.col("r").startswith('"2')) & ~(F.col("r") == '"2-HIGH"')
    return _u(sf_dir, spark, "?o status ?t", "?o priority ?r").filter(f)


@query(bgp_sql(["?c type Customer", "?c name ?n"], tail=" AND starts_with(t1.o, '\"Cust') AND contains(t1.o, '7') AND lower(t1.o) LIKE '%9\"'"))
def filter_string_fn(spark, sf_dir):
    n = F.col("n")
    return _u(sf_dir, spark, "?c type Customer", "?c name ?n").filter(n.startswith('"Cust') & n.contains("7") & F.lower(n).endswith('9"'))


@query(U + " SELECT CASE WHEN o LIKE '\"%' THEN 'literal' WHEN contains(o, ':') THEN 'node' ELSE 'class' END AS kind, count(*) AS n FROM t GROUP BY 1")
def filter_kind(spark, sf_dir):
    kind = F.when(F.col("o").startswith('"'), "literal").when(F.col("o").contains(":"), "node").otherwise("class")
    return triples(spark, sf_dir).select("s", "p", "o").distinct().groupBy(kind.alias("kind")).agg(F.count(F.lit(1)).alias("n"))


@query(bgp_sql(["?s type Supplier", "?s balance ?b"], ["s"]).replace("t0.s AS s", f"t0.s AS s, CAST({_num('t1.o')} * 2 AS DOUBLE) AS twice, 'eur' AS unit"))
def project_expr(spark, sf_dir):
    return _u(sf_dir, spark, "?s type Supplier", "?s balance ?b").select("s", (number("b") * 2).cast("double").alias("twice"), F.lit("eur").alias("unit"))


@query(bgp_sql(["?s type Supplier", "?s balance ?b"], ["s"]).replace("t0.s AS s", f"t0.s AS s, CASE WHEN {_num('t1.o')} < 0 THEN 'debt' ELSE 'credit' END AS side, coalesce(NULLIF(t1.o, ''), 'none') AS b"))
def project_case(spark, sf_dir):
    return _u(sf_dir, spark, "?s type Supplier", "?s balance ?b").select("s", F.when(number("b") < 0, "debt").otherwise("credit").alias("side"), F.coalesce(F.nullif("b", F.lit("")), F.lit("none")).alias("b"))


@query(bgp_sql(["?a ofNation ?n", "?a balance ?x", "?b ofNation ?n", "?b balance ?y"], ["a", "b"], tail=f" AND t0.o = 'nation:2' AND t0.s LIKE 'supplier:%' AND t2.s LIKE 'supplier:%' AND {_num('t1.o')} < {_num('t3.o')}"))
def theta_join_balance(spark, sf_dir):
    """Suppliers of one nation, the poorer beside the richer."""
    one = _u(sf_dir, spark, "?s type Supplier", "?s ofNation nation:2", "?s balance ?b", select=["s", "b"]).select("s", number("b").alias("b"))
    return one.select(F.col("s").alias("a"), F.col("b").alias("x")).join(one.select(F.col("s").alias("b"), F.col("b").alias("y")), F.col("x") < F.col("y")).select("a", "b")


_EV = "WITH e AS (SELECT event_id, ts, user_id, event_type FROM events)"


@query(_EV + ", m AS (SELECT event_id, user_id, max(CASE WHEN event_type = 'signup' THEN ts END) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) AS last_signup FROM e) SELECT event_id, user_id, last_signup FROM m")
def asof_signup(spark, sf_dir):
    """Each event with the user's latest earlier sign-up, by one window in place of a range join."""
    e = spark.read.parquet(f"{sf_dir}/events.parquet")
    w = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(Window.unboundedPreceding, -1)
    return e.select("event_id", "user_id", F.max(F.when(F.col("event_type") == "signup", F.col("ts"))).over(w).alias("last_signup"))


@query(_EV + " SELECT a.event_id AS error_id, b.event_id AS purchase_id FROM e a JOIN e b ON a.user_id = b.user_id AND a.event_type = 'error' AND b.event_type = 'purchase' AND b.ts >= a.ts AND b.ts < a.ts + INTERVAL 1 HOUR")
def interval_events(spark, sf_dir):
    """Purchases within an hour of the same user's error: equal hour buckets, then the exact condition."""
    e = spark.read.parquet(f"{sf_dir}/events.parquet").select("event_id", F.unix_micros(F.col("ts").cast("timestamp")).alias("at"), "user_id", "event_type")
    hour = 3_600_000_000
    bucket = F.floor(F.col("at") / hour)
    a = e.filter("event_type = 'error'").select(F.col("event_id").alias("error_id"), F.col("at").alias("a"), "user_id", F.explode(F.array(bucket, bucket + 1)).alias("h"))
    b = e.filter("event_type = 'purchase'").select(F.col("event_id").alias("purchase_id"), F.col("at").alias("b"), "user_id", bucket.alias("h"))
    return a.join(b, ["user_id", "h"]).filter((F.col("b") >= F.col("a")) & (F.col("b") < F.col("a") + hour)).select("error_id", "purchase_id")


# aggregates
@query(U + " SELECT p, count(*) AS n FROM t GROUP BY p")
def agg_count_by_predicate(spark, sf_dir):
    st = open_store(spark, sf_dir)
    return decode_ids(st.singles("pso").select(F.col("k1").alias("p"), F.round(F.col("n_k2") * F.col("avg_k3")).cast("long").alias("n")), st.ids(), ["p"])


@query(U + " SELECT p, count(DISTINCT s) AS n_subjects, count(DISTINCT o) AS n_objects FROM t GROUP BY p")
def agg_distinct_objects(spark, sf_dir):
    """From the statistics alone: the number of seconds in two orders."""
    st = open_store(spark, sf_dir)
    a = st.singles("pso").select(F.col("k1").alias("p"), F.col("n_k2").alias("n_subjects"))
    return decode_ids(a.join(st.singles("pos").select(F.col("k1").alias("p"), F.col("n_k2").alias("n_objects")), "p"), st.ids(), ["p"])


@query()
def agg_approx_distinct(spark, sf_dir):
    st = open_store(spark, sf_dir)
    return decode_ids(st.encoded().groupBy("p").agg(F.approx_count_distinct("o", 0.02).alias("about")), st.ids(), ["p"])


@query(UE + " SELECT 'sp' AS kind, s AS k1, p AS k2, count(*) AS n FROM enc GROUP BY ALL UNION ALL SELECT 'po', p, o, count(*) FROM enc GROUP BY ALL UNION ALL SELECT 'so', s, o, count(*) FROM enc GROUP BY ALL")
def agg_grouping_sets_stats(spark, sf_dir):
    return grouping_sets(open_store(spark, sf_dir).encoded())


@query(U + " SELECT coalesce(split_part(s, ':', 1), 'all') AS kind, coalesce(p, 'all') AS p, count(*) AS n FROM t GROUP BY ROLLUP (split_part(s, ':', 1), p)")
def agg_rollup_kind_predicate(spark, sf_dir):
    t = triples(spark, sf_dir).select("s", "p", "o").distinct().withColumn("kind", F.substring_index("s", ":", 1))
    return t.rollup("kind", "p").agg(F.count(F.lit(1)).alias("n")).select(F.coalesce("kind", F.lit("all")).alias("kind"), F.coalesce("p", F.lit("all")).alias("p"), "n")


@query(U + " SELECT coalesce(a.o, 'all') AS status, coalesce(b.o, 'all') AS priority, count(*) AS n FROM t a JOIN t b ON a.s = b.s AND a.p = 'status' AND b.p = 'priority' GROUP BY CUBE (a.o, b.o)")
def agg_cube_status_priority(spark, sf_dir):
    c = _u(sf_dir, spark, "?o status ?x", "?o priority ?y").cube("x", "y").agg(F.count(F.lit(1)).alias("n"))
    return c.select(F.coalesce("x", F.lit("all")).alias("status"), F.coalesce("y", F.lit("all")).alias("priority"), "n")


@query(U + " SELECT o AS part, count(*) AS n FROM t WHERE p = 'includesPart' GROUP BY o HAVING count(*) > 35")
def agg_having(spark, sf_dir):
    st = open_store(spark, sf_dir)
    n = joins.scan_pattern(st, Pattern.of("?s includesPart ?part"), "part").groupBy("part").agg(F.count(F.lit(1)).alias("n")).filter("n > 35")
    return decode_ids(n, st.ids(), ["part"])


_CENTS = f"CAST({_num('b.o')} * 100 AS BIGINT)"


@query(U + f" SELECT a.o AS nation, CAST(sum({_CENTS}) AS BIGINT) AS total, round(avg({_CENTS}), 6) AS mean, min({_CENTS}) AS least, max({_CENTS}) AS most FROM t a JOIN t b ON a.s = b.s AND a.p = 'ofNation' AND b.p = 'balance' GROUP BY 1")
def agg_sum_balance_by_nation(spark, sf_dir):
    c = (number("b") * 100).cast("long")
    return _u(sf_dir, spark, "?x ofNation ?nation", "?x balance ?b").groupBy("nation").agg(F.sum(c).alias("total"), F.round(F.avg(c), 6).alias("mean"), F.min(c).alias("least"), F.max(c).alias("most"))


@query(U + " SELECT a.o AS class, string_agg(DISTINCT b.p, ',' ORDER BY b.p) AS predicates FROM t a JOIN t b ON a.s = b.s WHERE a.p = 'type' GROUP BY 1")
def agg_group_concat(spark, sf_dir):
    st = open_store(spark, sf_dir)
    found = joins.scan_pattern(st, Pattern.of("?s type ?class"), "s").join(joins.scan_pattern(st, Pattern.of("?s ?p ?o"), "s"), "s").select("class", "p").distinct()
    return decode_ids(found, st.ids(), ["class", "p"]).groupBy("class").agg(F.array_join(F.sort_array(F.collect_list("p")), ",").alias("predicates"))


_DEG = U + ", d AS (SELECT s, count(*) AS n FROM t WHERE p = 'includesPart' GROUP BY s)"


@query(_DEG + " SELECT quantile_cont(n, 0.25) AS q1, quantile_cont(n, 0.5) AS q2, quantile_cont(n, 0.75) AS q3, max(n) AS most FROM d")
def agg_percentile_degree(spark, sf_dir):
    """From the pair statistics: parts of each order."""
    st = open_store(spark, sf_dir)
    d = st.pairs("spo").filter(F.col("k2") == st.id_of("includesPart").get("includesPart", -1))
    return d.agg(*(F.percentile("n", F.lit(q)).alias(f"q{k}") for k, q in enumerate((0.25, 0.5, 0.75), 1)), F.max("n").alias("most"))


@query(U + " SELECT p, min(o) AS example FROM t GROUP BY p")
def agg_sample_value(spark, sf_dir):
    return triples(spark, sf_dir).groupBy("p").agg(F.min("o").alias("example"))


_TYPES = ("click", "error", "purchase", "signup", "view")


@query("SELECT strftime(ts, '%Y-%m-%d') AS day, " + ", ".join(f"count(CASE WHEN event_type = '{t}' THEN 1 END) AS n_{t}" for t in _TYPES) + " FROM events GROUP BY 1")
def agg_pivot_type(spark, sf_dir):
    e = spark.read.parquet(f"{sf_dir}/events.parquet").select(F.date_format("ts", "yyyy-MM-dd").alias("day"), "event_type")
    return e.groupBy("day").pivot("event_type", list(_TYPES)).count().select("day", *(F.coalesce(t, F.lit(0)).alias(f"n_{t}") for t in _TYPES))


# windows, over groups or over a few rows
_PC = U + ", c AS (SELECT p, count(*) AS n FROM t GROUP BY p)"


@query(_PC + " SELECT p, n, CAST(rank() OVER (ORDER BY n DESC) AS INTEGER) AS place, CAST(dense_rank() OVER (ORDER BY n DESC) AS INTEGER) AS dense FROM c")
def win_frequency_rank(spark, sf_dir):
    w = Window.orderBy(F.desc("n"))  # one row for each predicate
    return agg_count_by_predicate(spark, sf_dir).select("p", "n", F.rank().over(w).alias("place"), F.dense_rank().over(w).alias("dense"))


@query(UE + _cuts("pos") + ", b AS (SELECT region_id, min((k1, k2, k3)) AS lo, max((k1, k2, k3)) AS hi FROM placed_pos GROUP BY 1) SELECT region_id, lo[1] AS lo_k1, lo[2] AS lo_k2, hi[1] AS hi_k1, hi[2] AS hi_k2, lead(lo[1]) OVER (ORDER BY region_id) AS next_k1, lead(lo[2]) OVER (ORDER BY region_id) AS next_k2 FROM b")
def win_region_bounds(spark, sf_dir):
    """Each region's least and greatest key and the least key of the next one."""
    w = Window.orderBy("region_id")  # one row for each region
    return open_store(spark, sf_dir).manifest("pos").select("region_id", "lo_k1", "lo_k2", "hi_k1", "hi_k2", F.lead("lo_k1").over(w).alias("next_k1"), F.lead("lo_k2").over(w).alias("next_k2"))


@query(UE + " SELECT p, CAST(max(gap) AS BIGINT) AS widest FROM (SELECT p, s - lag(s) OVER (PARTITION BY p ORDER BY s, o) AS gap FROM enc) GROUP BY p")
def win_gap(spark, sf_dir):
    st = open_store(spark, sf_dir)
    gap = F.col("k2") - F.lag("k2").over(Window.partitionBy("k1").orderBy("k2", "k3"))
    return st.index("pso").withColumn("gap", gap).groupBy(F.col("k1").alias("p")).agg(F.max("gap").alias("widest"))


_SM = U + ", s AS (SELECT s, p, o FROM raw WHERE CAST('0x' || substr(md5(concat_ws('|', s, p, o)), 1, 8) AS BIGINT) % 1000000 < 10000), n AS (SELECT s, ntile(4) OVER (ORDER BY s, p, o) AS tile FROM s)"


@query(_SM + " SELECT CAST(tile AS INTEGER) AS tile, min(s) AS cut, count(*) AS n FROM n GROUP BY tile")
def win_ntile_cuts(spark, sf_dir):
    from ..operators.labels import sample_triples

    s = sample_triples(triples(spark, sf_dir), 0.01)
    w = Window.orderBy("s", "p", "o")  # over the sample only
    return s.withColumn("tile", F.ntile(4).over(w)).groupBy("tile").agg(F.min("s").alias("cut"), F.count(F.lit(1)).alias("n"))


@query("SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY epoch_us(ts) // 1000000 RANGE BETWEEN 3600 PRECEDING AND CURRENT ROW) AS in_hour FROM events")
def win_moving_events(spark, sf_dir):
    e = spark.read.parquet(f"{sf_dir}/events.parquet").select("event_id", "user_id", F.unix_seconds(F.col("ts").cast("timestamp")).alias("at"))
    return e.select("event_id", F.count(F.lit(1)).over(Window.partitionBy("user_id").orderBy("at").rangeBetween(-3600, 0)).alias("in_hour"))


@query("SELECT DISTINCT o_custkey AS customer, first_value(o_orderkey) OVER w AS first_order, last_value(o_orderkey) OVER w AS last_order, coalesce(nth_value(o_orderkey, 2) OVER w, -1) AS second_order FROM orders WINDOW w AS (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING)")
def win_first_last(spark, sf_dir):
    w = Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey").rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    o = spark.read.parquet(f"{sf_dir}/orders.parquet")
    return o.select(F.col("o_custkey").alias("customer"), F.first("o_orderkey").over(w).alias("first_order"), F.last("o_orderkey").over(w).alias("last_order"), F.coalesce(F.nth_value("o_orderkey", 2).over(w), F.lit(-1).cast("long")).alias("second_order")).distinct()


@query(UI + " SELECT label, red, percent_rank() OVER w AS pr, cume_dist() OVER w AS cd FROM loc WINDOW w AS (PARTITION BY red ORDER BY n DESC, label)")
def win_percent_rank(spark, sf_dir):
    from ..operators.labels import label_counts, reducer_of

    w = Window.partitionBy("red").orderBy(F.desc("n"), "label")
    c = label_counts(open_store(spark, sf_dir).block_counts()).withColumn("red", reducer_of(F.col("label"), 8))
    return c.select("label", "red", F.percent_rank().over(w).alias("pr"), F.cume_dist().over(w).alias("cd"))


# sorts, limits, set operations
@query(UI + " SELECT label, n FROM cnt ORDER BY n DESC, label LIMIT 20")
def top_labels(spark, sf_dir):
    return open_store(spark, sf_dir).ids().orderBy(F.desc("n"), "label").limit(20).select("label", "n")


@query(U + ", c AS (SELECT p, o, count(*) AS n FROM t GROUP BY p, o) SELECT p, o, n FROM (SELECT *, row_number() OVER (PARTITION BY p ORDER BY n DESC, o) AS k FROM c) WHERE k <= 3")
def top_objects_per_predicate(spark, sf_dir):
    st = open_store(spark, sf_dir)
    named = decode_ids(st.pairs("pos").select(F.col("k1").alias("p"), F.col("k2").alias("o"), "n"), st.ids(), ["p", "o"])
    w = Window.partitionBy("p").orderBy(F.desc("n"), "o")
    return named.withColumn("k", F.row_number().over(w)).filter("k <= 3").drop("k")


@query(bgp_sql(["?s type Supplier", "?s balance ?b"], ["s", "b"], tail=f" ORDER BY {_num('t1.o')} DESC, t0.s LIMIT 10 OFFSET 5"))
def order_limit_offset(spark, sf_dir):
    return _u(sf_dir, spark, "?s type Supplier", "?s balance ?b").orderBy(number("b").desc(), "s").offset(5).limit(10)


@query(U + " SELECT DISTINCT o AS n FROM t WHERE p = 'ofNation' AND s LIKE 'customer:%'")
def distinct_bindings(spark, sf_dir):
    return run(open_store(spark, sf_dir), parse_query("SELECT DISTINCT ?n WHERE { ?c a Customer ; ofNation ?n }"))


@query(U + " SELECT a.s AS x FROM t a JOIN t b ON a.s = b.s WHERE a.p = 'ofNation' AND a.o = 'nation:3' AND b.p = 'type' AND b.o IN ('Customer', 'Supplier')")
def union_patterns(spark, sf_dir):
    return run(open_store(spark, sf_dir), parse_query("SELECT ?x WHERE { { ?x a Customer . ?x ofNation nation:3 } UNION { ?x a Supplier . ?x ofNation nation:3 } }"))


def _nations(spark, sf_dir, cls):
    st = open_store(spark, sf_dir)
    return _u(sf_dir, spark, f"?x type {cls}", "?x ofNation ?n", select=["n"])


_NC = U + ", c AS (SELECT a.o AS n FROM t a JOIN t b ON a.s = b.s WHERE a.p = 'ofNation' AND b.p = 'type' AND b.o = 'Customer'), s AS (SELECT a.o AS n FROM t a JOIN t b ON a.s = b.s WHERE a.p = 'ofNation' AND b.p = 'type' AND b.o = 'Supplier')"
for _name, _op, _call in (("intersect_bindings", "INTERSECT", "intersect"), ("except_bindings", "EXCEPT", "subtract"), ("union_all_bag", "UNION ALL", "unionAll"), ("intersect_all_bag", "INTERSECT ALL", "intersectAll"), ("except_all_bag", "EXCEPT ALL", "exceptAll")):

    def _set(call: str):
        return lambda spark, sf_dir: getattr(_nations(spark, sf_dir, "Customer"), call)(_nations(spark, sf_dir, "Supplier"))

    query(f"{_NC} SELECT n FROM c {_op} SELECT n FROM s", _name)(_set(_call))


_HALF = "o_orderdate < TIMESTAMP '1998-01-01'"


@query(U + " , d AS (SELECT s FROM t WHERE p = 'orderedOn' AND CAST(trim(o, '\"') AS DATE) < DATE '1998-01-01'), x AS (SELECT s, p, o FROM t WHERE p = 'status'), a AS (SELECT * FROM x WHERE s IN (SELECT s FROM d)) SELECT s, p, o, 'only_second' AS side FROM x WHERE s NOT IN (SELECT s FROM a)")
def graph_diff(spark, sf_dir):
    """Triples of one load that the other lacks, with the side they are on."""
    st = open_store(spark, sf_dir)
    whole = _u(sf_dir, spark, "?s status ?o").select("s", F.lit("status").alias("p"), "o")
    early = _u(sf_dir, spark, "?s orderedOn ?d").filter(date("d") < "1998-01-01").select("s")
    first = whole.join(early, "s", "left_semi")
    both = first.withColumn("x", F.lit(1)).join(whole.withColumn("y", F.lit(1)), ["s", "p", "o"], "full_outer")
    return both.filter("x IS NULL OR y IS NULL").select("s", "p", "o", F.when(F.col("x").isNull(), "only_second").otherwise("only_first").alias("side"))


# scalar functions
@query(U + " SELECT s, split_part(s, ':', 1) AS kind, regexp_extract(s, ':([0-9]+)$', 1) AS key, upper(trim(o, '\"')) AS loud, regexp_replace(o, '[^A-Za-z]', '', 'g') AS letters FROM t WHERE p = 'name'")
def fn_string_terms(spark, sf_dir):
    t = triples(spark, sf_dir).filter("p = 'name'").select("s", "o").distinct()
    return t.select("s", F.substring_index("s", ":", 1).alias("kind"), F.regexp_extract("s", ":([0-9]+)$", 1).alias("key"), F.upper(F.expr("trim(BOTH '\"' FROM o)")).alias("loud"), F.regexp_replace("o", "[^A-Za-z]", "").alias("letters"))


@query(Y + " SELECT CAST(sum(strlen(o)) AS BIGINT) AS n_bytes, CAST(sum(length(o)) AS BIGINT) AS n_chars FROM raw")
def fn_bytes_vs_chars(spark, sf_dir):
    return triples(spark, sf_dir, "y").agg(F.sum(F.octet_length("o").cast("long")).alias("n_bytes"), F.sum(F.length("o").cast("long")).alias("n_chars"))


@query(UI + " SELECT label, md5(label) AS m, sha256(label) AS h, CAST('0x' || substr(md5(label), 1, 8) AS BIGINT) % 97 AS bucket FROM cnt")
def fn_hash_terms(spark, sf_dir):
    return open_store(spark, sf_dir).ids().select("label", F.md5("label").alias("m"), F.sha2("label", 256).alias("h"), F.pmod(F.conv(F.substring(F.md5("label"), 1, 8), 16, 10).cast("long"), F.lit(97)).alias("bucket"))


@query(UI + " SELECT id, id << 3 AS up, id >> 2 AS down, id & 255 AS low, id | 1 AS odd, lpad(upper(to_hex(id)), 8, '0') AS digits FROM ids")
def fn_bits(spark, sf_dir):
    i = F.col("id")
    return open_store(spark, sf_dir).ids().select("id", F.shiftleft(i, 3).alias("up"), F.shiftright(i, 2).alias("down"), i.bitwiseAND(F.lit(255)).alias("low"), i.bitwiseOR(F.lit(1)).alias("odd"), F.lpad(F.hex(i), 8, "0").alias("digits"))


@query(UI + " SELECT label, n, CAST(floor(log2(n)) AS BIGINT) AS scale, CAST(ceil(n / 7.0) AS BIGINT) AS weeks, round(n / 3.0, 4) AS third, greatest(n, 10) AS hi, least(n, 10) AS lo FROM cnt")
def fn_math(spark, sf_dir):
    n = F.col("n")
    return open_store(spark, sf_dir).ids().select("label", "n", F.floor(F.log2(n)).alias("scale"), F.ceil(n / 7).alias("weeks"), F.round(n / 3, 4).alias("third"), F.greatest(n, F.lit(10)).alias("hi"), F.least(n, F.lit(10)).alias("lo"))


@query(U + " SELECT s, year(d) AS y, month(d) AS m, date_diff('day', DATE '1992-01-01', d) AS since, strftime(date_trunc('month', d), '%Y-%m-%d') AS month FROM (SELECT s, CAST(trim(o, '\"') AS DATE) AS d FROM t WHERE p = 'orderedOn')")
def fn_date_parts(spark, sf_dir):
    d = date("o")
    t = triples(spark, sf_dir).filter("p = 'orderedOn'").select("s", "o").distinct()
    return t.select("s", F.year(d).cast("long").alias("y"), F.month(d).cast("long").alias("m"), F.datediff(d, F.lit("1992-01-01").cast("date")).cast("long").alias("since"), F.date_format(F.date_trunc("month", d), "yyyy-MM-dd").alias("month"))


@query("SELECT event_id, CAST(json_extract_string(props, '$.k') AS BIGINT) AS k FROM events")
def fn_json_prop(spark, sf_dir):
    return spark.read.parquet(f"{sf_dir}/events.parquet").select("event_id", F.from_json("props", "k bigint")["k"].alias("k"))


@query(U + """ SELECT concat('{"s":"', a.s, '","n":"', replace(b.o, '"', chr(92) || '"'), '"}') AS row FROM t a JOIN t b ON a.s = b.s WHERE a.p = 'ofNation' AND a.o = 'nation:15' AND b.p = 'name' AND a.s LIKE 'supplier:%'""")
def fn_json_rows(spark, sf_dir):
    return _u(sf_dir, spark, "?s ofNation nation:15", "?s name ?n", "?s type Supplier").select(F.to_json(F.struct("s", "n")).alias("row"))


@query(U + ", g AS (SELECT s, count(*) AS n, string_agg(o, ',' ORDER BY o) AS parts, bool_or(o = 'part:0') AS has_first FROM t WHERE p = 'includesPart' GROUP BY s) SELECT * FROM g")
def fn_array_neighbours(spark, sf_dir):
    a = F.sort_array(F.collect_list("o"))
    g = triples(spark, sf_dir).filter("p = 'includesPart'").select("s", "o").distinct().groupBy("s").agg(a.alias("a"))
    return g.select("s", F.size("a").cast("long").alias("n"), F.array_join("a", ",").alias("parts"), F.array_contains("a", "part:0").alias("has_first"))


@query(U + ", d AS (SELECT s, CAST(split_part(o, ':', 2) AS BIGINT) AS k FROM t WHERE p = 'includesPart') SELECT s, CAST(sum(k) AS BIGINT) AS total, count(CASE WHEN k % 2 = 0 THEN 1 END) AS n_even, bool_or(k > 150) AS has_high FROM d GROUP BY s")
def fn_array_hof(spark, sf_dir):
    k = F.substring_index("o", ":", -1).cast("long")
    g = triples(spark, sf_dir).filter("p = 'includesPart'").select("s", "o").distinct().groupBy("s").agg(F.collect_list(k).alias("a"))
    return g.select("s", F.aggregate("a", F.lit(0).cast("long"), lambda x, y: x + y).alias("total"), F.size(F.filter("a", lambda x: x % 2 == 0)).cast("long").alias("n_even"), F.exists("a", lambda x: x > 150).alias("has_high"))


@query(U + " SELECT s, string_agg(concat(p, '=', o), ';' ORDER BY p) AS facts, max(CASE WHEN p = 'ofNation' THEN o END) AS nation FROM t WHERE s LIKE 'supplier:%' AND p <> 'supplies' GROUP BY s")
def fn_map_star(spark, sf_dir):
    t = triples(spark, sf_dir).filter("s LIKE 'supplier:%' AND p <> 'supplies'").select("s", "p", "o").distinct()
    m = t.groupBy("s").agg(F.map_from_entries(F.sort_array(F.collect_list(F.struct("p", "o")))).alias("m"))
    return m.select("s", F.array_join(F.transform(F.map_keys("m"), lambda k: F.concat(k, F.lit("="), F.element_at("m", k))), ";").alias("facts"), F.element_at("m", "ofNation").alias("nation"))


# forms of the query language
@query(U + " SELECT count(*) > 0 AS answer FROM t WHERE p = 'ofNation' AND o = 'nation:3'")
def ask_exists(spark, sf_dir):
    return run(open_store(spark, sf_dir), parse_query("ASK { ?x ofNation nation:3 }"))


def _text(name: str, text: str, sql: str, dataset: str = "u"):
    """A query given as text, with its twin."""

    @query(sql, name)
    def f(spark, sf_dir):
        return run(open_store(spark, sf_dir, dataset), parse_query(text))


_text("construct_nation_region", "CONSTRUCT { ?c inRegion ?r } WHERE { ?c a Customer ; ofNation ?n . ?n inRegion ?r }", U + " SELECT DISTINCT a.s AS s, 'inRegion' AS p, b.o AS o FROM t a JOIN t b ON a.o = b.s WHERE a.p = 'ofNation' AND b.p = 'inRegion' AND a.s LIKE 'customer:%'")
_text("describe_supplier", "DESCRIBE supplier:1", U + " SELECT s, p, o FROM t WHERE s = 'supplier:1' OR o = 'supplier:1'")
_text("describe_found", "DESCRIBE ?n WHERE { ?n inRegion region:1 }", U + ", d AS (SELECT s FROM t WHERE p = 'inRegion' AND o = 'region:1') SELECT s, p, o FROM t WHERE s IN (FROM d) OR o IN (FROM d)")
_text("values_inline", "SELECT ?x ?n WHERE { ?x name ?n . VALUES ?x { region:0 nation:1 part:2 no:thing } }", U + " SELECT s AS x, o AS n FROM t WHERE p = 'name' AND s IN ('region:0', 'nation:1', 'part:2')")
_text("values_pairs", "SELECT ?s ?o WHERE { ?s ofNation ?o . VALUES (?s ?o) { (supplier:1 nation:0) (supplier:2 nation:1) (customer:3 nation:4) (customer:5 nation:5) } }", U + " SELECT s, o FROM t WHERE p = 'ofNation' AND (s, o) IN (('supplier:1', 'nation:0'), ('supplier:2', 'nation:1'), ('customer:3', 'nation:4'), ('customer:5', 'nation:5'))")
_text("subselect_top", "SELECT ?s ?n WHERE { ?s ofNation ?n . { SELECT ?s WHERE { ?s a Supplier ; balance ?b . BIND(?b * 1 AS ?v) } ORDER BY DESC(?v) ?s LIMIT 3 } }", U + f", b AS (SELECT a.s AS s FROM t a JOIN t c ON a.s = c.s WHERE a.p = 'type' AND a.o = 'Supplier' AND c.p = 'balance' ORDER BY {_num('c.o')} DESC, a.s LIMIT 3) SELECT b.s AS s, t.o AS n FROM b JOIN t ON t.s = b.s AND t.p = 'ofNation'")
_text("group_having", "SELECT ?n (COUNT(?c) AS ?k) (SUM(?b) AS ?total) WHERE { ?c a Customer ; ofNation ?n ; balance ?b } GROUP BY ?n HAVING(COUNT(*) > 5)", U + f" SELECT a.o AS n, count(a.s) AS k, CAST(sum({_num('b.o')}) AS DOUBLE) AS total FROM t a JOIN t b ON a.s = b.s WHERE a.p = 'ofNation' AND b.p = 'balance' AND a.s LIKE 'customer:%' GROUP BY 1 HAVING count(*) > 5")
_text("filter_text", 'SELECT ?c ?x WHERE { ?c a Customer ; name ?x ; balance ?b . FILTER(?b >= 1000 && ?b < 5000) FILTER CONTAINS(?x, "1") FILTER(?c NOT IN (customer:1, customer:11)) }', U + f" SELECT a.s AS c, a.o AS x FROM t a JOIN t b ON a.s = b.s WHERE a.p = 'name' AND b.p = 'balance' AND a.s LIKE 'customer:%' AND {_num('b.o')} >= 1000 AND {_num('b.o')} < 5000 AND contains(trim(a.o, '\"'), '1') AND a.s NOT IN ('customer:1', 'customer:11')")
_text("bind_text", "SELECT ?s ?twice WHERE { ?s a Supplier ; balance ?b . BIND(?b * 2 AS ?v) BIND(STRLEN(?b) AS ?twice) }", U + " SELECT s, length(trim(o, '\"')) AS twice FROM t WHERE p = 'balance' AND s LIKE 'supplier:%'")
_text("exists_text", "SELECT ?o WHERE { ?o a Order . FILTER EXISTS { ?o shippedBy supplier:1 } FILTER NOT EXISTS { ?o status \"F\" } }", U + " SELECT s AS o FROM t WHERE p = 'type' AND o = 'Order' AND s IN (SELECT s FROM t WHERE p = 'shippedBy' AND o = 'supplier:1') AND s NOT IN (SELECT s FROM t WHERE p = 'status' AND o = '\"F\"')")
_text("path_sequence", "SELECT ?c ?r WHERE { ?c a Supplier . ?c ofNation/inRegion ?r }", U + " SELECT a.s AS c, b.o AS r FROM t a JOIN t b ON a.o = b.s WHERE a.p = 'ofNation' AND b.p = 'inRegion' AND a.s LIKE 'supplier:%'")
_text("path_inverse", "SELECT ?o WHERE { customer:5 ^placedBy ?o }", U + " SELECT s AS o FROM t WHERE p = 'placedBy' AND o = 'customer:5'")
_text("path_alternative", "SELECT DISTINCT ?s ?o WHERE { ?s ofNation|inRegion ?o }", U + " SELECT DISTINCT s, o FROM t WHERE p IN ('ofNation', 'inRegion')")
_text("path_grouped", "SELECT DISTINCT ?a ?b WHERE { ?a a Nation . ?a (^ofNation/segment)|(inRegion/name) ?b }", U + " SELECT DISTINCT a.o AS a, b.o AS b FROM t a JOIN t b ON a.s = b.s WHERE a.p = 'ofNation' AND b.p = 'segment' UNION SELECT a.s, b.o FROM t a JOIN t b ON a.o = b.s WHERE a.p = 'inRegion' AND b.p = 'name'")

_EDGES = U + ", e AS (SELECT s, o FROM t WHERE p IN ('placedBy', 'ofNation', 'inRegion'))"
_REACH = "WITH RECURSIVE" + _EDGES.removeprefix("WITH") + ", r AS (SELECT s, o FROM e UNION SELECT r.s, e.o FROM r JOIN e ON r.o = e.s)"
_text("path_plus_links", "SELECT ?s ?o WHERE { ?s (placedBy|ofNation|inRegion)+ ?o }", _REACH + " SELECT s, o FROM r")
_text("path_plus_from", "SELECT ?o WHERE { order:7 (placedBy|ofNation|inRegion)+ ?o }", _REACH + " SELECT o FROM r WHERE s = 'order:7'")
_text("path_plus_into", "SELECT ?s WHERE { ?s (placedBy|ofNation|inRegion)+ region:2 }", _REACH + " SELECT s FROM r WHERE o = 'region:2'")
_text("path_star", "SELECT ?s ?o WHERE { ?s a Nation . ?s inRegion* ?o }", U + " SELECT s, o FROM t WHERE p = 'inRegion' UNION SELECT s, s FROM t WHERE p = 'type' AND o = 'Nation'")
_text("path_opt", "SELECT ?s ?o WHERE { ?s a Supplier . ?s (ofNation/inRegion)? ?o }", U + " SELECT a.s AS s, b.o AS o FROM t a JOIN t b ON a.o = b.s WHERE a.p = 'ofNation' AND b.p = 'inRegion' AND a.s LIKE 'supplier:%' UNION SELECT s, s FROM t WHERE p = 'type' AND o = 'Supplier'")


@query(U + " SELECT s, count(*) AS n FROM t WHERE s LIKE 'nation:%' GROUP BY s")
def sql_view_star(spark, sf_dir):
    """Plain SQL over the store's views."""
    return open_store(spark, sf_dir).sql("SELECT d.label AS s, sum(x.n) AS n FROM u_sp_o x JOIN u_dictionary d ON d.id = x.k1 WHERE d.label LIKE 'nation:%' GROUP BY d.label")


# other sources
def _source(kind: str):
    @query("SELECT * FROM customer", name=f"source_{kind}")
    def f(spark, sf_dir):
        from ..staging import fresh

        path = fresh(spark, f"source-{kind}")
        rows = spark.read.parquet(f"{sf_dir}/customer.parquet")
        rows.write.format(kind).save(path)
        return spark.read.schema(rows.schema).format(kind).load(path)


for _k in ("csv", "json", "orc"):
    _source(_k)


def _sink(kind: str):
    @query(bgp_sql(["?c ofNation nation:2", "?c segment ?g"]), name=f"sink_{kind}")
    def f(spark, sf_dir):
        """Answers written to a sink and read back."""
        from ..sources.sinks import read_back, write_answers
        from ..staging import fresh

        out = _u(sf_dir, spark, "?c ofNation nation:2", "?c segment ?g")
        path = fresh(spark, f"sink-{kind}")
        write_answers(out, kind, path)
        return read_back(spark, kind, path, out.schema)


for _k in ("parquet", "csv", "json"):
    _sink(_k)


@query(U + " SELECT s, p, o FROM t WHERE p = 'inRegion' OR p = 'ofNation'")
def sink_triples(spark, sf_dir):
    """Constructed triples written as text lines, read by the line source with a filter on the predicate."""
    from ..sources import ntriples
    from ..staging import fresh

    made = run(open_store(spark, sf_dir), parse_query("CONSTRUCT { ?s inRegion ?r . ?x ofNation ?n . ?x name ?t } WHERE { { ?s inRegion ?r } UNION { ?x ofNation ?n . ?x name ?t } }"))
    path = fresh(spark, "sink-triples")
    ntriples.write(made, path)
    return ntriples.source(spark, path).filter("p <> 'name'").select("s", "p", "o")


@query(U + " SELECT a.o AS o, b.s AS s FROM t a JOIN t b ON a.o = b.o WHERE a.s = 'supplier:1' AND a.p = 'ofNation' AND b.p = 'ofNation'")
def udtf_neighbours(spark, sf_dir):
    """Subjects that share an object, by a table function over lines of text."""
    from ..sources import ntriples

    spark.udtf.register("parse_line", ntriples.ParseLine)
    facts = triples(spark, sf_dir).filter("p = 'ofNation'").select("s", "p", "o").distinct()
    ntriples.to_lines(facts).createOrReplaceTempView("sixway_lines")
    rows = spark.sql("SELECT x.s, x.p, x.o FROM sixway_lines, LATERAL parse_line(value) x")
    rows.createOrReplaceTempView("sixway_parsed")
    return spark.sql("SELECT a.o AS o, b.s AS s FROM sixway_parsed a JOIN sixway_parsed b ON a.o = b.o WHERE a.s = 'supplier:1'")
