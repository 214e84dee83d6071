from collections import Counter

import pytest
from pyspark.sql import functions as F

from sixway.operators import ids, indexes, labels, ranges, stats, translate
from sixway.sources.mapping import triples
from sixway.store import Sizing, TripleStore, open_store


def counts_for(spark, sizes):
    """Label counts whose reducers get exactly these numbers of labels."""
    need, rows, k = list(sizes), [], 0
    import hashlib

    while any(need):
        label = f"x{k}"
        red = int(hashlib.md5(label.encode()).hexdigest()[:8], 16) % len(sizes)
        if need[red]:
            need[red] -= 1
            rows.append((label, 100 - k % 7))
        k += 1
    return spark.createDataFrame(rows, "label string, n long")


def test_id_formula(spark):
    c = counts_for(spark, (4, 6, 5))
    local = labels.local_ids(c, 3)
    off = {r["red"]: (r["num_keys"], r["least"], r["first"]) for r in ids.reducer_offsets(local, 3).collect()}
    assert off == {0: (4, 4, 12), 1: (6, 4, 12), 2: (5, 4, 14)}
    got = ids.loose_ids(c, 3).join(local.select("label", "red"), "label").collect()
    by = {r: sorted(x["id"] for x in got if x["red"] == r) for r in range(3)}
    assert by == {0: [0, 3, 6, 9], 1: [1, 4, 7, 10, 12, 13], 2: [2, 5, 8, 11, 14]}


def test_empty_reducer(spark):
    c = counts_for(spark, (0, 3, 2))
    off = [(r["num_keys"], r["least"], r["first"]) for r in ids.reducer_offsets(labels.local_ids(c, 3), 3).orderBy("red").collect()]
    assert off == [(0, 0, 0), (3, 0, 0), (2, 0, 3)]
    assert sorted(r["id"] for r in ids.loose_ids(c, 3).collect()) == list(range(5))


def test_strict_order_is_spread(spark, monkeypatch):
    rows = [(f"x{k:04d}", 1 if k > 20 else 50 - k) for k in range(600)]
    monkeypatch.setattr(ranges, "RANK_ROWS", 50)
    df = spark.createDataFrame(rows, "label string, n long")
    got = ids.strict_ids(df)
    assert [r["label"] for r in got.orderBy("id").collect()] == [r[0] for r in sorted(rows, key=lambda r: (-r[1], r[0]))]
    ranked = ranges.global_rank(df, [F.desc("n"), F.asc("label")], 600)
    assert sorted(r["pos"] for r in ranked.collect()) == list(range(1, 601))


def test_split_points_are_exact(spark, monkeypatch):
    monkeypatch.setattr(ranges, "RANK_ROWS", 40)
    rows = [(k % 7, k % 13, k) for k in range(500)]
    df = spark.createDataFrame(rows, "k1 long, k2 long, k3 long")
    for k in (2, 4, 9):
        want = [sorted(rows)[i * 500 // k] for i in range(1, k)]
        assert ranges.split_points(df, ["k1", "k2", "k3"], k) == want


def test_load_reads_the_raw_data_twice(spark, sf):
    st = TripleStore(spark, sf, "u").load()
    assert st.passes == 2
    assert st.regions == 4 and st.reducers == 8 and Sizing().regions(10**9) == 100 and Sizing().reducers(10**9) == 200
    assert 1000 < st.sample().count() < 4000  # a target for each region, whatever the data's size
    assert all(len(st.region_list(p)) == 4 for p in stats.PERMS)


def test_translation_is_one_exchange(spark, sf):
    st = open_store(spark, sf)
    plan = translate.encode_triples(triples(spark, sf), st.translation())._jdf.queryExecution().executedPlan().toString()
    before, after = plan.split("MapInArrow")
    assert "Exchange" in before and "hashpartitioning(block_id" not in before  # only the distinct above it
    assert after.count("Exchange") == 1 and "Join" not in after


def test_crowded_blocks_are_split(spark):
    rows = [(k % 3, f"s{k}", "p", f"o{k % 50}") for k in range(900)]
    t = spark.createDataFrame(rows, "block_id int, s string, p string, o string")
    counts = labels.block_label_counts(t)
    words = sorted({x for r in rows for x in r[1:]})
    number = {w: k for k, w in enumerate(words)}
    known = spark.createDataFrame([(w, k) for w, k in number.items()], "label string, id long")
    translation = translate.block_translation(translate.label_postings(known, labels.block_labels(counts)))
    crowded = translate.crowded_blocks(counts, 70)
    assert {r["parts"] for r in crowded.collect()} == {5}
    want = {tuple(number[x] for x in r[1:]) for r in rows}
    assert {tuple(r) for r in translate.encode_triples(t, translation, crowded).collect()} == want == {tuple(r) for r in translate.encode_triples(t, translation).collect()}


def test_invariants(spark, sf):
    st = open_store(spark, sf)
    raw = triples(spark, sf).count()
    assert st.ids().agg(F.sum("n")).first()[0] == 3 * raw
    d = ids.id_density(st.ids()).first()
    assert (d["holes"], d["min_id"], d["n_labels"]) == (0, 0, 5214)
    n = st.encoded().count()
    assert n == 23873
    for perm in stats.PERMS:
        assert st.pairs(perm).agg(F.sum("n")).first()[0] == n
        assert abs(st.singles(perm).agg(F.sum(F.col("n_k2") * F.col("avg_k3"))).first()[0] - n) < 1e-6
        assert st.index(perm).count() == n


def test_statistics_by_hand(spark):
    enc = spark.createDataFrame([(1, 2, 3), (1, 2, 4), (5, 2, 3)], "s long, p long, o long")
    ps = stats.pair_stats(enc, "pso")
    assert {(r.k1, r.k2, r.n) for r in ps.collect()} == {(2, 1, 2), (2, 5, 1)}
    assert [tuple(r) for r in stats.single_stats(ps).collect()] == [(2, 2, 1.5)]
    assert [tuple(r) for r in stats.single_stats(stats.pair_stats(enc, "pos")).collect()] == [(2, 2, 1.5)]


def test_translations_agree(spark, sf):
    st = open_store(spark, sf)
    want = {tuple(r) for r in st.encoded().collect()}
    assert {tuple(r) for r in translate.encode_triples_headtail(triples(spark, sf), st.ids(), 100).collect()} == want
    back = ids.decode_ids(st.encoded(), st.ids(), ["s", "p", "o"])
    assert back.exceptAll(triples(spark, sf).select("s", "p", "o").distinct()).isEmpty()


def test_balance_of_sampled_cuts(spark, sf):
    st = open_store(spark, sf)
    good = labels.balance(indexes.place(st.encoded(), "pso", st.cuts("pso")), "region_id").first()
    bad = labels.balance(triples(spark, sf).withColumn("red", labels.reducer_of(F.col("p"), 4)), "red").first()
    assert good["ratio"] <= 1.5 < bad["ratio"]


def test_edge_keys_merge(spark):
    enc = spark.createDataFrame([(s, 1, 7) for s in range(30)], "s long, p long, o long")
    placed = indexes.place(enc, "ops", [(7, 1, 10), (7, 1, 20)])
    part = stats.pair_stats_in_regions(placed)
    assert part.count() == 3
    assert [tuple(r) for r in stats.merge_edge_stats(part).collect()] == [(7, 1, 30)]


def test_cut_tree_counts_cuts(spark):
    cuts = [(3, 5), (3, 9), (8, 0)]
    rows = [(a, b) for a in range(10) for b in range(0, 12, 3)]
    got = spark.createDataFrame(rows, "a long, b long").withColumn("r", ranges.region_of([F.col("a"), F.col("b")], cuts)).collect()
    assert all(r["r"] == sum(c <= (r["a"], r["b"]) for c in cuts) for r in got)


def test_many_cuts_are_searched(spark, monkeypatch):
    rows = [(a, b, f"w{a}{b}") for a in range(40) for b in range(0, 12, 3)]
    df = spark.createDataFrame(rows, "a long, b long, w string")
    for columns, keys in ((["a", "b"], [(r[0], r[1]) for r in rows]), (["w"], [(r[2],) for r in rows])):
        cuts = sorted(set(keys))[::3]
        monkeypatch.setattr(ranges, "TREE_CUTS", 10_000)
        tree = df.select(*columns, ranges.region_of([F.col(c) for c in columns], cuts).alias("r")).collect()
        monkeypatch.setattr(ranges, "TREE_CUTS", 2)
        assert df.select(*columns, ranges.region_of([F.col(c) for c in columns], cuts).alias("r")).collect() == tree


def test_line_source_by_stretches(spark, sf, tmp_path):
    from sixway.sources import ntriples

    facts = triples(spark, sf).select("s", "p", "o").filter("p in ('name', 'inRegion')").distinct()
    odd = spark.createDataFrame([("doc:1", "text", '"a \\ b\n\"q\" é"')], "s string, p string, o string")
    path = f"file://{tmp_path}/lines"
    ntriples.write(facts.union(odd), path)
    want = sorted(map(tuple, facts.union(odd).collect()))
    for stretch in (1 << 26, 1000, 37):
        got = ntriples.source(spark, path, stretch)
        assert sorted(map(tuple, got.collect())) == want
    some = ntriples.source(spark, path, 1000).filter("p = 'inRegion'")
    assert sorted(map(tuple, some.collect())) == [r for r in want if r[1] == "inRegion"]


def test_stream_sink(spark, sf, tmp_path):
    from sixway.sources.sinks import stream_answers
    from sixway.streaming import events as ev

    stream = ev.source(spark, ev.split_by_day(spark, sf), per_trigger=2).select("event_id", "event_type")
    stream_answers(stream, "json", f"{tmp_path}/out", f"{tmp_path}/checkpoint")
    assert spark.read.schema("event_id long").json(f"{tmp_path}/out").distinct().count() == spark.read.parquet(f"{sf}/events.parquet").count()


@pytest.mark.parametrize("rate", [0.0, 1.0])
def test_sample_ends(spark, sf, rate):
    t = triples(spark, sf)
    assert labels.sample_triples(t, rate).count() == (t.count() if rate else 0)


def test_block_counts_sum(spark, sf):
    t = triples(spark, sf)
    got = Counter({r["label"]: r["n"] for r in labels.label_counts(labels.block_label_counts(t)).collect()})
    assert got == Counter({r["label"]: r["n"] for r in labels.label_counts_direct(t).collect()})
