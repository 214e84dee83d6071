import pytest
from pyspark.sql import functions as F

from sixway.operators import joins
from sixway.operators.indexes import set_bucket_ordering
from sixway.operators.ids import decode_ids
from sixway.plans import planner
from sixway.plans.algebra import Group, Pattern
from sixway.plans.execute import bindings, run, run_many
from sixway.plans.parser import QuerySyntaxError, parse_query
from sixway.store import EncodedStore, Sizing, open_store
from sixway.workloads.answers import BGPS, TWO


def bag(df):
    return sorted(map(tuple, df.select(*sorted(df.columns)).collect()))


@pytest.fixture(scope="module")
def st(spark, sf):
    return open_store(spark, sf)


def brute(st, texts):
    """Nested loops over all triples as labels."""
    rows = [tuple(r) for r in decode_ids(st.encoded(), st.ids(), ["s", "p", "o"]).collect()]
    found = [{}]
    for text in texts:
        terms = text.split(None, 2)
        fit = [r for r in rows if all(t.startswith("?") or t == v for t, v in zip(terms, r))]
        nxt = []
        for b in found:
            for r in fit:
                new = dict(b)
                if all(new.setdefault(t[1:], v) == v for t, v in zip(terms, r) if t.startswith("?")):
                    nxt.append(new)
        found = nxt
    return sorted(tuple(b[k] for k in sorted(b)) for b in found)


@pytest.mark.parametrize("name", ["bgp_q1", "bgp_q4", "bgp_q10", "bgp_q11"])
def test_against_nested_loops(st, name):
    assert bag(run(st, Group.of(*BGPS[name]))) == brute(st, BGPS[name])


def test_joins_agree(st):
    ps = [Pattern.of(t) for t in TWO]
    want = bag(joins.hash_join(st, ps))
    assert bag(joins.merge_join(st, ps, "o")) == want
    assert bag(joins.region_merge_join(st, ps, "o")) == want
    assert bag(joins.central_join(st, ps, "o")) == want
    few = joins.scan_pattern(st, ps[0])
    assert bag(joins.bind_join(st, few, ps[1], "o", limit=5)) == want


def test_merge_join_has_no_exchange_and_no_sort(spark, st):
    set_bucket_ordering(spark)
    old = {k: spark.conf.get(k) for k in ("spark.sql.adaptive.enabled", "spark.sql.autoBroadcastJoinThreshold")}
    spark.conf.set("spark.sql.adaptive.enabled", "false")
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
    try:
        ps = [Pattern.of(t) for t in ("?o placedBy ?c", "?o status ?t", "?o priority ?r")]
        plan = joins.merge_join(st, ps, "o")._jdf.queryExecution().executedPlan().toString()
        assert plan.count("SortMergeJoin") == 2 and "Exchange" not in plan and "Sort [" not in plan
        one = joins.merge_join(st, ps[:1], "o").selectExpr("c", "o % 7 AS x")
        mixed = joins.sort_merge_join(st, [one], [Pattern.of("?c segment ?g")], "c")._jdf.queryExecution().executedPlan().toString()
        assert mixed.count("Exchange hashpartitioning") == 1
    finally:
        for k, v in old.items():
            spark.conf.set(k, v)


def plan_of(df):
    return df._jdf.queryExecution().executedPlan().toString()


def test_scan_reaches_the_files(st):
    plan = plan_of(joins.scan_pattern(st, Pattern.of("?s ofNation nation:2")))
    assert "EqualTo(z," in plan and "EqualTo(k1" in plan and "EqualTo(k2" in plan


def test_lookups_read_one_range(st):
    assert len(st.region_list("spo")) == 4 and len(st.label_cuts()) == 3
    for df in (st.lookup_labels(["nation:2", "no:thing"]), st.lookup_ids([5, 7])):
        part = plan_of(df).split("PartitionFilters: [")[1].split("]")[0]
        assert "region_id" in part and "In(" in plan_of(df).split("PushedFilters")[1]
    assert [r["label"] for r in st.lookup_labels(["nation:2", "no:thing"]).collect()] == ["nation:2"]
    assert {r["id"] for r in st.lookup_ids([5, 7, 10**9]).collect()} == {5, 7}


def test_largest_scan_stays_in_place(spark, st):
    set_bucket_ordering(spark)
    old = {k: spark.conf.get(k) for k in ("spark.sql.adaptive.enabled", "spark.sql.autoBroadcastJoinThreshold")}
    spark.conf.set("spark.sql.adaptive.enabled", "false")
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
    try:
        ps = [Pattern.of(t) for t in ("?o includesPart ?p", "?o shippedBy ?s", "?o status ?t")]
        plan = plan_of(joins.region_merge_join(st, ps, "o", 0))
        assert plan.count("SortMergeJoin") == 2 and plan.count("Exchange") == 2
    finally:
        for k, v in old.items():
            spark.conf.set(k, v)


def test_one_value_over_several_regions(spark, st):
    """A value with most of the rows fills several regions; its pairs meet once each, and its rows stay where they are."""
    enc = spark.createDataFrame([(1, 0, o) for o in range(900)] + [(s, 0, s) for s in range(2, 100)], "s long, p long, o long")
    own = EncodedStore(st, enc, Sizing(region_rows=100, least_regions=1))
    own._kept["terms"] = {"rel": 0}
    p = Pattern.of("?s rel ?o")
    assert len(own.region_list("pso")) == 10 and sum(r.lo[1] <= 1 <= r.hi[1] for r in own.region_list("pso")) >= 9
    other = spark.createDataFrame([(1, 7), (1, 8), (50, 9), (10**6, 1), (-5, 1)], "s long, x long")
    got = joins.region_merge_join(own, [p, other], "s")
    assert got.count() == 2 * 900 + 1 and got.distinct().count() == got.count()
    where = got.filter("s = 1").select(F.spark_partition_id().alias("t")).distinct().count()
    assert where >= 9


def test_repeated_variable(spark, st):
    enc = spark.createDataFrame([(1, 0, 1), (2, 0, 3), (4, 0, 4), (0, 0, 0)], "s long, p long, o long")
    own = EncodedStore(st, enc)
    own._kept["terms"] = {"rel": 0}
    assert sorted(r["x"] for r in joins.scan_pattern(own, Pattern.of("?x rel ?x")).collect()) == [0, 1, 4]
    assert [r["x"] for r in joins.scan_pattern(own, Pattern.of("?x ?x ?x")).collect()] == [0]


def test_central_join_is_bounded(st):
    ps = [Pattern.of("?s segment ?g"), Pattern.of("?t segment ?g")]
    with pytest.raises(joins.TooLarge, match="output"):
        joins.central_join(st, ps, "g", planner.Limits(central_output=500))
    with pytest.raises(joins.TooLarge, match="input"):
        joins.central_join(st, ps, "g", planner.Limits(central_rows=10))


def test_adaptive_is_static(st):
    for name in ("bgp_q2", "bgp_q3", "bgp_q8", "bgp_long_chain"):
        g = Group.of(*BGPS[name])
        steps = []
        got = bag(bindings(st, g, steps=steps))
        assert got == bag(bindings(st, g, adaptive=False))
        assert steps and all(s.rows is not None for s in steps) and steps[-1].rows == len(got)
        # nothing fits on one machine: the same answers from the cluster
        far = []
        assert bag(bindings(st, g, limits=planner.Limits(central_rows=0), steps=far)) == got
        assert all(s.place == "distributed" for s in far)


def test_a_wrong_estimate_moves_the_join(st):
    steps = []
    g = Group.of("?a segment ?g", "?b segment ?g")
    got = bindings(st, g, limits=planner.Limits(startup=1000.0, central_output=100), steps=steps)
    assert steps[0].place == "distributed" and got.count() == steps[0].rows > 100


def test_unknown_constant_and_empty_group(st):
    assert run(st, Group.of("?x type no:thing", "?x name ?n")).isEmpty()
    assert bindings(st, Group()).count() == 1


def test_planner_rules():
    assert [planner.threads(b) for b in (0, 1, 99, 100, 199, 200, 5_999, 6_000, 10**9)] == [1, 1, 1, 1, 1, 2, 59, 60, 60]
    assert planner.allot_slots([4, 6], 40) == [4, 6]
    for ask in ([30, 60, 30], [1, 99], [5] * 20):
        got = planner.allot_slots(ask, 40)
        assert sum(got) <= 40 and min(got) >= 1
    ranges = planner.split_key_space([(k, 1) for k in range(1000)], 7, 100)
    assert len(ranges) == 7 and ranges[0][0] == 0 and ranges[-1][1] == 999 and sum(r[2] for r in ranges) == 1000
    assert all(a[1] + 1 == b[0] for a, b in zip(ranges, ranges[1:]))


def test_parser():
    g = parse_query('PREFIX k: <urn:part:> SELECT DISTINCT ?o WHERE { ?o includesPart k:7 ; a Order . FILTER(?o != "x") OPTIONAL { ?o status ?t } } ORDER BY DESC(?o) LIMIT 3 OFFSET 1')
    assert [p.o.text for p in g.patterns] == ["part:7", "Order"] and g.distinct and g.limit == 3 and g.offset == 1 and g.order == [("o", False)]
    g = parse_query("SELECT ?n (COUNT(DISTINCT ?c) AS ?k) WHERE { ?c ^knows/ofNation ?n . FILTER NOT EXISTS { ?c gone ?x } } GROUP BY ?n HAVING(SUM(?c) > 2) ORDER BY DESC(?k)")
    assert [(p.s.text, p.p.text, p.o.text) for p in g.patterns] == [("?_path0", "knows", "?c"), ("?_path0", "ofNation", "?n")] and g.variables == ["c", "n"]
    assert g.aggregates == [("COUNT", "c", True, "k"), ("SUM", "c", False, "_having1")] and g.group_by == ["n"] and g.exists[0][0] is False
    g = parse_query("CONSTRUCT { ?a near ?b } WHERE { ?a (x|^y)+ ?b . VALUES (?a ?b) { (k:1 k:2) } { SELECT ?a WHERE { ?a z ?c } LIMIT 2 } }")
    assert g.form == "construct" and g.paths[0][1].kind == "plus" and g.paths[0][1].parts[0].kind == "alt" and g.values == [(["a", "b"], [("k:1", "k:2")])] and g.subs[0].limit == 2
    for bad in ("SELECT ?x { ?x a/ }", "SELECT (FOO(?x) AS ?y) { ?x a ?y }", "DESCRIBE", "SELECT ?x { ?x a y } GROUP ?x", "SELECT ?x { VALUES ?x { } } trailing"):
        with pytest.raises(QuerySyntaxError, match="position"):
            parse_query(bad)
    for bad in ("SELECT WHERE { }", "SELECT ?x { ?x a }", "SELECT ?x { ?x a y ", "PICK ?x {}"):
        with pytest.raises(QuerySyntaxError, match="position"):
            parse_query(bad)


def test_cardinalities_are_exact(st):
    for name in ("bgp_q4", "bgp_q9"):
        for t in BGPS[name]:
            assert planner.lookup(st, Pattern.of(t)).rows == joins.scan_pattern(st, Pattern.of(t)).count()


def test_tasks_flat_then_linear(spark, sf):
    from sixway.workloads.answers import elastic_tasks

    rows = sorted(map(tuple, elastic_tasks(spark, sf).collect()))
    fixed = rows[0][2]
    assert all(t <= 5 for _, n, _, t in rows if n <= fixed)
    big = [(n, t) for _, n, _, t in rows if n > 2 * fixed]
    assert all(abs(t / n * fixed - 4) < 1 for n, t in big)


def test_closure_of_long_chains_and_cycles(spark):
    from sixway.plans.paths import reachable, reachable_from

    chain = spark.createDataFrame([(k, k + 1) for k in range(150)] + [(200, 201), (201, 202), (202, 200)], "s long, o long")
    got = reachable(chain)
    assert got.count() == 150 * 151 // 2 + 9
    assert {r["o"] for r in reachable_from(chain, 145).collect()} == {146, 147, 148, 149, 150}
    assert {r["o"] for r in reachable_from(chain, 201).collect()} == {200, 201, 202}


def test_several_users_at_once(st):
    groups = [Group.of(*BGPS[n]) for n in ("bgp_q1", "bgp_q4", "bgp_q8", "bgp_q10")]
    for g, df in zip(groups, run_many(st, groups, slots=6)):
        assert bag(df) == bag(run(st, g))


def test_passing_tables_can_be_cleared(spark, st):
    from sixway.staging import clear_passing

    out = run(st, Group.of(*BGPS["bgp_q8"]))
    want = bag(out)
    assert clear_passing(spark) >= 2 and clear_passing(spark) == 0
    assert bag(run(st, Group.of(*BGPS["bgp_q8"]))) == want


def test_names_are_complete():
    import __spark_entry__

    q, o = __spark_entry__.queries(), __spark_entry__.oracle_sql()
    assert set(o) <= set(q) and len([k for k in q if not k.startswith("op")]) > 150
