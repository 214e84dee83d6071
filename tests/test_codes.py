import numpy as np
from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F

from sixway.functions import varlen as vl
from sixway.sources import ntriples
from sixway.workloads.codes import EDGES

GOLDEN = {0: "80", 63: "BF", 64: "C040", 8191: "DFFF", 8192: "E02000", 2**20 - 1: "EFFFFF", 2**20: "F0100000", 2**27 - 1: "F7FFFFFF", 2**27: "F808000000", -1: "7F", -64: "40", -65: "3FBF", -8192: "2000", -8193: "1FDFFF"}


def test_golden(spark):
    rows = spark.createDataFrame([(v,) for v in GOLDEN], "x long").select("x", F.hex(vl.vl_encode(F.col("x"))).alias("c")).collect()
    assert {r["x"]: r["c"] for r in rows} == GOLDEN


def test_python_twin_and_lengths(spark):
    rows = spark.createDataFrame([(v,) for v in EDGES], "x long").select("x", vl.vl_encode(F.col("x")).alias("c"), vl.vl_length(F.col("x")).alias("n")).collect()
    assert [bytes(r["c"]) for r in rows] == vl.vl_encode_np(np.array([r["x"] for r in rows]))
    assert all(len(r["c"]) == r["n"] for r in rows)


@settings(max_examples=300, deadline=None)
@given(st.lists(st.tuples(*[st.integers(-(2**63), 2**63 - 1)] * 3), min_size=2, max_size=20))
def test_composite_order(keys):
    coded = [b"".join(vl.vl_encode_np(np.array(k, dtype=object))) for k in keys]
    assert sorted(range(len(keys)), key=lambda i: (keys[i], i)) == sorted(range(len(keys)), key=lambda i: (coded[i], i))


def test_lines_round_trip(spark):
    rows = [("a:1", "p", '"x \\"quoted\\" \\\\ back"'), ("a:2", "p", '"line\nbreak\ttab"'), ("a:3", "q", "b:4"), ("é:5", "q", '"ünïcode \\n not a break"')]
    df = spark.createDataFrame(rows, "s string, p string, o string")
    good, bad = ntriples.parse(ntriples.to_lines(df))
    assert sorted(tuple(r)[:3] for r in good.collect()) == sorted(rows) and bad.isEmpty()


def test_lines_tags_types_and_bad(spark):
    text = spark.createDataFrame([('<urn:a> <urn:b> "v"@en-GB .',), ('_:x <urn:b> "1"^^<urn:int> . # why',), ("# only a remark",), ("",), ('<urn:a> <urn:b> "open .',)], "value string")
    good, bad = ntriples.parse(text)
    assert {(r.s, r.o, r.tag) for r in good.collect()} == {("a", '"v"', "@en-GB"), ("_:x", '"1"', "^^<urn:int>")}
    assert bad.count() == 1


def test_data_source(spark, tmp_path):
    f = tmp_path / "x.nt"
    f.write_text("<urn:a> <urn:b> <urn:c> .\nnonsense\n")
    assert [tuple(r) for r in ntriples.source(spark, f"file://{f}").collect()] == [("a", "b", "c")]
