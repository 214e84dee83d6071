"""Property paths: closures by rounds, and pairs of any path."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..operators.joins import scan_pattern
from ..staging import materialise
from .algebra import Path, Pattern, Term


def reachable(edges: DataFrame) -> DataFrame:
    """(s, o) for all pairs joined by one or more edges, however long the way.

    A round joins what is new with all that is known, on both sides, so reach doubles; it
    ends when nothing is new. Every round is written to shared storage, so lineage stays short.
    """
    found = newest = materialise(edges.select("s", "o").distinct(), "edges")
    while True:
        ahead = newest.alias("a").join(found.alias("b"), F.expr("a.o = b.s")).selectExpr("a.s AS s", "b.o AS o")
        behind = found.alias("a").join(newest.alias("b"), F.expr("a.o = b.s")).selectExpr("a.s AS s", "b.o AS o")
        newest = materialise(ahead.union(behind).distinct().join(found, ["s", "o"], "left_anti"), "reach")
        if newest.isEmpty():
            return found
        found = materialise(found.unionAll(newest), "reach")


def reachable_from(edges: DataFrame, start: int) -> DataFrame:
    """(o) for all nodes that one or more edges lead to from one node: only the newest are extended."""
    step = materialise(edges.select("s", "o").distinct(), "edges")
    found = newest = materialise(step.filter(F.col("s") == start).select("o"), "front")
    while not newest.isEmpty():
        grown = newest.join(step.withColumnRenamed("o", "far"), newest["o"] == F.col("s")).select(F.col("far").alias("o")).distinct()
        newest = materialise(grown.join(found, "o", "left_anti"), "front")
        found = materialise(found.unionAll(newest), "front")
    return found


def _nodes(store, near: DataFrame | None = None) -> DataFrame:
    """(s, o): every subject and object with itself, or those nodes only that the path's start is known to be one of."""
    if near is not None:
        both = near.distinct()
    elif store.has("singles spo") and store.has("singles osp"):
        both = store.singles("spo").select(F.col("k1").alias("s")).union(store.singles("osp").select("k1")).distinct()
    else:
        both = store.encoded().select("s").union(store.encoded().select("o")).distinct()
    return both.select("s", F.col("s").alias("o"))


def pairs_of(store, path: Path, near: DataFrame | None = None) -> DataFrame:
    """(s, o) as ids of all pairs that a path joins; of the empty way only those from ``near``, where that is given."""
    if path.kind == "pred":
        return scan_pattern(store, Pattern(Term("?s"), Term(path.parts[0]), Term("?o")))
    if path.kind == "inv":
        return pairs_of(store, path.parts[0]).selectExpr("o AS s", "s AS o")
    if path.kind == "alt":
        return reduce(DataFrame.union, (pairs_of(store, p) for p in path.parts)).distinct()
    if path.kind == "seq":
        step = lambda a, b: a.alias("a").join(b.alias("b"), F.expr("a.o = b.s")).selectExpr("a.s AS s", "b.o AS o")
        return reduce(step, (pairs_of(store, p) for p in path.parts)).distinct()
    inner = pairs_of(store, path.parts[0])
    if path.kind == "opt":
        return inner.union(_nodes(store, near)).distinct()
    closed = reachable(inner)
    return closed if path.kind == "plus" else closed.union(_nodes(store, near)).distinct()


def path_bindings(store, s: Term, path: Path, o: Term, near: DataFrame | None = None) -> DataFrame:
    """Bindings of the ends of a path; a constant end bounds what is followed.

    ``near`` has the nodes that the rest of the query leaves for the path's start.
    """
    known = store.id_of(*(t.text for t in (s, o) if not t.is_var))
    if any(not t.is_var and t.text not in known for t in (s, o)):
        return store.spark.createDataFrame([], ", ".join(f"`{t.name}` long" for t in (s, o) if t.is_var) or "_exists long")
    if path.kind == "plus" and s.is_var != o.is_var:
        edges = pairs_of(store, path.parts[0])
        if o.is_var:
            return reachable_from(edges, known[s.text]).select(F.col("o").alias(o.name))
        return reachable_from(edges.selectExpr("o AS s", "s AS o"), known[o.text]).select(F.col("o").alias(s.name))
    rows = pairs_of(store, path, near)
    for c, t in (("s", s), ("o", o)):
        if not t.is_var:
            rows = rows.filter(F.col(c) == known[t.text])
    if s.is_var and o.is_var and s.name == o.name:
        return rows.filter("s = o").select(F.col("s").alias(s.name))
    out = [F.col(c).alias(t.name) for c, t in (("s", s), ("o", o)) if t.is_var]
    return rows.select(*out) if out else rows.select(F.lit(1).cast("long").alias("_exists")).limit(1)
