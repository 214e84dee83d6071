"""What the queries need beyond small inputs: bounds, counts without statistics, order without exchanges, given tables."""

import numpy as np
import pytest
from pyspark.sql import functions as F

from sixway.functions import varlen as vl
from sixway.measures import compressed_sizes, folder_bytes
from sixway.operators import baselines, indexes, joins, translate
from sixway.operators.ids import decode_ids
from sixway.plans import planner
from sixway.plans.algebra import Group, Pattern
from sixway.plans.execute import run
from sixway.plans.parser import parse_query
from sixway.sources import mapping
from sixway.store import TripleStore, open_store
from sixway.workloads import answers, codes


def bag(df):
    return sorted(map(tuple, df.select(*sorted(df.columns)).collect()))


@pytest.fixture(scope="module")
def st(spark, sf):
    return open_store(spark, sf)


def test_cardinalities_need_no_statistics(spark, sf):
    new = TripleStore(spark, sf, "u")
    texts = ["?s type Order", "nation:3 ?p ?o", "?s ?p nation:2", "order:7 includesPart ?o", "nation:3 type Nation", "?s ?p ?o", "?s no:where ?o"]
    counted = [planner.measured(new, Pattern.of(t)) for t in texts]
    assert not any(new.has(f"{kind} {p}") for kind in ("table", "pairs", "singles") for p in planner.PERMS) and not new.has("by_label")
    for perm in planner.PERMS:
        new.singles(perm)
    for key in [k for k in new._kept if k.startswith(("count ", "single ", "distinct "))]:
        del new._kept[key]
    assert [planner.measured(new, Pattern.of(t)) for t in texts] == counted


def test_decoding_many_rows_is_decoding_few(st):
    some = joins.scan_pattern(st, Pattern.of("?o priority ?r")).withColumn("none", F.lit(None).cast("long"))
    want = bag(decode_ids(some, st.ids(), some.columns))
    assert bag(decode_ids(some, st.ids(), some.columns, many=0)) == want
    assert bag(decode_ids(some, st.ids(), some.columns, most=10, many=0)) == want


def test_a_join_beyond_one_machine_goes_to_the_cluster(st):
    ps = [Pattern.of(t) for t in ("?c ofNation nation:2", "?c segment ?g", "?c balance ?b")]
    small = planner.Limits(central_rows=5)
    with pytest.raises(joins.TooLarge):
        joins.central_join(st, ps, "c", small)
    got = answers._central_or_far(lambda: joins.central_join(st, ps, "c", small), lambda: joins.region_merge_join(st, ps, "c"))
    assert bag(got) == bag(joins.central_join(st, ps, "c"))


def test_neighbours_as_they_lie(spark, st, tmp_path):
    rows = [(0, 1, 1, 1), (0, 1, 1, 3), (0, 1, 1, 2), (0, 2, 0, 0), (1, 3, 0, 0), (1, 2, 9, 9)]
    df = spark.createDataFrame(rows, "region_id int, k1 long, k2 long, k3 long").coalesce(1)
    assert indexes.unsorted_neighbours(df).first()[0] == 2
    df.write.parquet(f"file://{tmp_path}/x")
    kept = spark.read.schema(df.schema).parquet(f"file://{tmp_path}/x")
    assert indexes.unsorted_neighbours(kept).first()[0] == 2
    assert indexes.unsorted_neighbours(df.withColumn("region_id", 1 - F.col("region_id"))).first()[0] == 3  # the second region begins below the first one's end
    plan = indexes.sorted_runs(st.index("spo"), indexes.below_np)._jdf.queryExecution().executedPlan().toString()
    assert "Exchange" not in plan and "Window" not in plan


def test_lengths_by_numpy(spark):
    xs = [x for x in codes.EDGES]
    want = [r[0] for r in spark.createDataFrame([(x,) for x in xs], "x long").select(vl.vl_length(F.col("x"))).collect()]
    assert vl.vl_length_np(np.array(xs, np.int64)).tolist() == want


def test_views_are_built_by_name(spark, sf):
    new = TripleStore(spark, sf, "u")
    assert new.sql("SELECT sum(n) AS n FROM v_sp_o", "v_").first()["n"] == new.encoded().count()
    assert new.has("pairs spo") and not new.has("table spo") and not new.has("singles spo")


def test_paths_from_known_starts_build_no_statistics(spark, sf):
    new = TripleStore(spark, sf, "u")
    got = run(new, parse_query("SELECT ?s ?o WHERE { ?s a Nation . ?s inRegion* ?o }"))
    assert got.count() == 50 and not new.has("singles osp")
    assert run(new, parse_query("SELECT ?s ?o WHERE { ?s inRegion* ?o }")).count() == new.encoded().selectExpr("explode(array(s, o)) AS x").distinct().count() + 25


def test_edges_are_decoded(spark):
    rows = codes.roundtrip(codes.edges(spark)).collect()
    assert [r["decoded"] for r in rows] == codes.EDGES and [r["in_key"] for r in rows] == codes.EDGES


@pytest.mark.parametrize("query", [codes.code_table, codes.vl_decode_roundtrip, answers.parsed_patterns, answers.slot_allotment])
def test_a_given_table_is_read(spark, sf, query):
    seen = []
    real = type(spark.read).parquet
    try:
        type(spark.read).parquet = lambda self, *paths, **o: seen.extend(paths) or real(self, *paths, **o)
        assert query(spark, sf).count() > 0
    finally:
        type(spark.read).parquet = real
    assert any(str(p).startswith(sf) for p in seen)


def test_the_central_store_reads_the_raw_data_once_and_is_sorted(spark, sf, monkeypatch):
    reads = []
    real = baselines.triples
    monkeypatch.setattr(baselines, "triples", lambda *a: reads.append(a) or real(*a))
    paths = baselines.import_central(spark, sf, region_rows=5_000)
    assert len(reads) == 1
    want = bag(baselines._hashed(real(spark, sf)).distinct())
    for perm, path in paths.items():
        rows = spark.read.parquet(path)
        assert rows.select("region_id").distinct().count() >= 4
        assert indexes.unsorted_neighbours(rows.select("region_id", *indexes.KEY)).first()[0] == 0
        assert bag(rows.select(*(F.col(k).alias(c) for c, k in zip(perm, indexes.KEY)))) == want


def test_sizes_are_those_of_files_sorted_for_each_compression(spark, st, tmp_path, monkeypatch):
    dealt = []
    real = type(st.encoded()).repartitionById
    monkeypatch.setattr(type(st.encoded()), "repartitionById", lambda self, *a: dealt.append(a) or real(self, *a))
    got = {r["compression"]: r["bytes"] for r in compressed_sizes(st).collect()}
    assert len(dealt) == 6
    for codec, size in got.items():
        paths = [f"file://{tmp_path}/{codec}-{perm}" for perm in planner.PERMS]
        for perm, path in zip(planner.PERMS, paths):
            indexes.write_index(st.encoded(), perm, st.cuts(perm), path, codec)
        assert size == sum(folder_bytes(spark, path) for path in paths) > 0


def test_packed_keys_never_fall(spark):
    values = [-(1 << 40), -1, 0, 1, 2, 7, 8, 1 << 31, 1 << 62]
    keys = [(a, b, c) for a in values for b in values for c in values]
    df = spark.createDataFrame(keys, "k1 long, k2 long, k3 long")
    for width in (1, 3, 21, 22, 31, 40):
        rows = sorted(df.select(*indexes.KEY, indexes.packed(width).alias("x")).collect())
        assert all(a["x"] <= b["x"] for a, b in zip(rows, rows[1:]))
    assert df.filter("k1 between 0 and 8 and k2 between 0 and 8 and k3 between 0 and 8").select(indexes.packed(20)).distinct().count() == 5**3


def test_orders_are_written_side_by_side_and_sorted(spark, sf):
    new = TripleStore(spark, sf, "u").orders()
    for perm in planner.PERMS:
        assert new.has("table " + perm) and indexes.unsorted_neighbours(new.index(perm)).first()[0] == 0
        assert bag(new.index(perm).select(*(F.col(k).alias(c) for c, k in zip(perm, indexes.KEY)))) == bag(new.encoded())


def test_files_of_a_region_are_compared_by_name(spark, tmp_path):
    for name, keys in (("a", [1, 2]), ("b", [3, 5, 4]), ("c", [6]), ("d", [9]), ("e", [8])):
        spark.createDataFrame([(0, k, 0, 0) for k in keys], "region_id int, k1 long, k2 long, k3 long").coalesce(1).write.parquet(f"file://{tmp_path}/{name}")
    kept = spark.read.parquet(*(f"file://{tmp_path}/{name}" for name in "abcde"))
    assert indexes.unsorted_neighbours(kept).first()[0] == 2
    assert "file_path" not in str(indexes.sorted_runs(kept, indexes.below_np).columns) and dict(indexes.sorted_runs(kept, indexes.below_np).dtypes)["file"] == "bigint"


@pytest.mark.parametrize("dataset", ["u", "y", "s"])
def test_wide_rows_are_the_triples(spark, sf, dataset, monkeypatch):
    new = TripleStore(spark, sf, dataset)
    monkeypatch.setattr(translate, "LOOKUP_ROWS", 100)
    wide = translate.encode_triples(new.raw_wide(), new.translation(), translate.crowded_blocks(new.block_counts(), 70), mapping.shapes(dataset))
    want = translate.encode_triples(mapping.triples(spark, sf, dataset), new.translation())
    assert bag(wide) == bag(want) == bag(new.encoded()) and new.raw_rows() >= want.count()
    back = decode_ids(want, new.ids(), ["s", "p", "o"])
    assert bag(back) == bag(mapping.triples(spark, sf, dataset).select("s", "p", "o").distinct())


def test_wide_rows_without_a_subject_or_an_object_give_no_fact(spark):
    rows = [(0, 0, "a", "x"), (0, 0, "a", None), (0, 0, None, "x"), (1, 0, "x", "a")]
    wide = spark.createDataFrame(rows, "block_id int, kind int, a0 string, a1 string")
    words = spark.createDataFrame([(b, w, i) for b in (0, 1) for i, w in enumerate(["a", "x", "p", "q"])], "block_id int, label string, id long")
    got = translate.encode_triples(wide, words, None, {0: [(0, "p", 1), (1, "q", 0)]})
    assert bag(got) == bag(spark.createDataFrame([(0, 2, 1), (1, 3, 0), (1, 2, 0), (0, 3, 1)], "s long, p long, o long"))


def test_the_central_experiment_brings_the_fixed_relation_once(spark, sf, monkeypatch):
    fixed, samples = answers.elastic_stores(spark, sf)
    scanned = []
    real = joins.scan_pattern
    monkeypatch.setattr(joins, "scan_pattern", lambda st, *a: scanned.append(st) or real(st, *a))
    got = answers.elastic_join_central(spark, sf)
    assert sum(st is fixed for st in scanned) == 1 and all(st.has("regions pso") for st in (fixed, *samples.values()))
    assert bag(got) == bag(answers.elastic_join_rows(spark, sf))


@pytest.mark.parametrize("query", [answers.executed_steps, answers.estimate_quality])
def test_the_suite_finds_its_orders_written(spark, sf, monkeypatch, query):
    new, seen = TripleStore(spark, sf, "u"), []
    monkeypatch.setattr(answers, "open_store", lambda *a: new)
    monkeypatch.setattr(answers, "bindings", lambda st, *a, **k: seen.append([st.has("table " + p) for p in ("pos", "pso")]))
    assert query(spark, sf).count() == 0
    assert len(seen) == len(answers.BGPS) and all(map(all, seen))
