"""Running a query graph: static (one lazy plan) or adaptive (re-planned after every join)."""

from __future__ import annotations

import re
from concurrent.futures import ThreadPoolExecutor
from dataclasses import replace
from functools import reduce

import pyarrow as pa
from pyspark import inheritable_thread_target
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..operators.ids import decode_ids
from ..operators.joins import TooLarge, central_table, largest_scan, region_merge_join, scan_pattern, spanned_regions
from ..staging import materialise
from .algebra import Group, Pattern, Term
from .parser import number
from .paths import path_bindings
from .planner import Input, JoinStep, Limits, allot_slots, choose_permutation, fold, lookup, map_tasks, plan_next


#: A task for each region of an order is worth it if the scan spans one of so many.
WORTH = 8
#: Nodes that are described by range scans of their own.
DESCRIBED = 16


def _static(store, patterns: list[Pattern]) -> DataFrame:
    """All joins in one plan, in greedy order of exact pattern sizes; Spark adapts inside it."""
    inputs = sorted(((lookup(store, p), p) for p in patterns), key=lambda x: (x[0].rows, x[0].name))
    state, p = inputs.pop(0)
    out = scan_pattern(store, p)
    while inputs:
        linked = [x for x in inputs if set(x[0].variables) & set(state.variables)]
        pick = min(linked or inputs, key=lambda x: (fold([state, x[0]]).rows, x[0].rows, x[0].name))
        inputs.remove(pick)
        on = [v for v in pick[0].variables if v in state.variables]
        scan = scan_pattern(store, pick[1], on[0] if on else None)
        out = out.join(scan, on) if on else out.crossJoin(scan)
        state = fold([state, pick[0]])
    return out


def _distributed(store, sources: list, var: str | None) -> DataFrame:
    """A join on the cluster: over the regions of the largest scan, or by a sort-merge if there is none.

    A scan that spans few of its order's regions isn't worth a task for every region; then
    all inputs pass an exchange.
    """
    scans = [x for x in sources if isinstance(x, Pattern)]
    if var and scans:
        top = scans[largest_scan(store, scans, var)]
        if len(spanned_regions(store, top, var)) * WORTH >= len(store.region_list(choose_permutation(top, var))):
            return region_merge_join(store, sources, var, sources.index(top))
    frames = [scan_pattern(store, x, var) if isinstance(x, Pattern) else x for x in sources]
    return reduce(lambda a, b: a.join(b.hint("merge"), on) if (on := [c for c in a.columns if c in b.columns and c != "_exists"]) else a.crossJoin(b), frames)


def _adaptive(store, patterns: list[Pattern], limits: Limits, steps: list[JoinStep]) -> DataFrame:
    """Join by join, each run by the algorithm, at the place and with the resources that were chosen for it.

    Each result is kept (in the driver while it is small, else on shared storage), its true
    size replaces the estimate, and the rest is planned anew. ``steps`` gets what ran.
    """
    sources: dict[str, Pattern | DataFrame | pa.Table] = {}
    state: list[Input] = []
    for k, p in enumerate(patterns):
        i = lookup(store, p)
        i.name = f"{k}"
        sources[i.name] = p
        state.append(i)
    as_frame = lambda x: store.spark.createDataFrame(x) if isinstance(x, pa.Table) else x
    while (nxt := plan_next(state, limits)) is not None:
        step, inputs = nxt
        mine = [sources[i.name] for i in inputs]
        var = step.variables[0] if step.variables else None
        out = None
        if step.place == "central" and var:
            try:
                out = central_table(store, mine, var, limits, step.resources)
                rows = out.num_rows
            except TooLarge:  # the estimate was too low
                step = replace(step, place="distributed", resources=map_tasks(inputs))
        if out is None:
            out = materialise(_distributed(store, [as_frame(x) for x in mine], var), "step")
            rows = out.count()
        steps.append(replace(step, rows=rows))
        guess = fold(inputs)
        name = "(" + " ".join(i.name for i in inputs) + ")"
        sources[name] = out
        state = [i for i in state if i not in inputs] + [Input(name, guess.variables, rows, {v: min(b, rows) for v, b in guess.bindings.items()})]
    last = sources[state[0].name]
    return scan_pattern(store, last) if isinstance(last, Pattern) else as_frame(last)


def _join_on_shared(out: DataFrame, more: DataFrame, how: str = "inner") -> DataFrame:
    on = [c for c in out.columns if c in more.columns]
    if on:
        return out.join(more, on, how)
    return out.crossJoin(more) if how == "inner" else out


def _inline(store, names: list[str], rows: list[tuple[str, ...]]) -> DataFrame:
    """Rows of a query's own data as ids; rows with an unknown label match nothing."""
    known = store.id_of(*(t for row in rows for t in row))
    return store.spark.createDataFrame([tuple(known[t] for t in row) for row in rows if all(t in known for t in row)], ", ".join(f"`{n}` long" for n in names))


def bindings(store, group: Group, adaptive: bool = True, limits: Limits = Limits(), steps: list[JoinStep] | None = None) -> DataFrame:
    """Id bindings of a group: patterns, paths, unions, inline data, sub-queries, optional, minus and existence parts."""
    steps = steps if steps is not None else []
    store.id_of(*dict.fromkeys(c for p in group.patterns for c in p.constants))  # one lookup for all
    parts: list[DataFrame] = []
    if group.patterns:
        parts.append(_adaptive(store, group.patterns, limits, steps) if adaptive else _static(store, group.patterns))
    for arms in group.union:
        parts.append(reduce(lambda a, b: a.unionByName(b, allowMissingColumns=True), (bindings(store, g, adaptive, limits, steps) for g in arms)))
    ends = {x.name for p in group.patterns for x in (p.s, p.o) if x.is_var}
    for s, path, o in group.paths:
        near = parts[0].select(F.col(s.name).alias("s")) if group.patterns and s.is_var and s.name in ends else None
        parts.append(path_bindings(store, s, path, o, near))
    parts += [_inline(store, *v) for v in group.values]
    for g in group.subs:
        parts.append(solutions(store, g, adaptive, limits, steps)[0])
    if not parts:  # the empty group has one empty binding
        parts.append(store.spark.range(1).select(F.lit(1).cast("long").alias("_exists")))
    out = reduce(_join_on_shared, parts)
    for g in group.optional:
        more = bindings(store, g, adaptive, limits, steps)
        out = out.join(more, [c for c in out.columns if c in more.columns], "left")
    for g in group.minus:
        out = _join_on_shared(out, bindings(store, g, adaptive, limits, steps), "left_anti")
    for wanted, g in group.exists:
        there = bindings(store, g, adaptive, limits, steps)
        if any(c in out.columns for c in there.columns):
            out = _join_on_shared(out, there, "left_semi" if wanted else "left_anti")
        elif there.isEmpty() == wanted:  # says nothing about any binding: all or none
            out = out.limit(0)
    return out


_NAMES = re.compile("`([^`]*)`")


def _labelled(store, df: DataFrame, names: list[str]) -> DataFrame:
    """The same rows with the labels of some id columns beside them."""
    copied = df.select("*", *(F.col(n).alias(f"{n}__label") for n in names))
    return decode_ids(copied, store.ids(), [f"{n}__label" for n in names]) if names else df


def _aggregated(name: str, of: str, distinct: bool) -> Column:
    """An aggregate of a group's bindings; sums and means read literals as numbers."""
    label = F.col(f"{of}__label") if of else None
    if name == "COUNT":
        column = F.col(of) if of else F.lit(1)
        return F.count_distinct(column) if distinct and of else F.count(column)
    if name in ("SUM", "AVG"):
        value = F.expr(number(f"`{of}__label`"))
        value = F.sum_distinct(value) if distinct and name == "SUM" else F.sum(value) if name == "SUM" else F.avg(value)
        return value.cast("double")
    if name == "GROUP_CONCAT":
        texts = F.collect_set(label) if distinct else F.collect_list(label)
        return F.array_join(F.sort_array(texts), " ")
    return {"MIN": F.min, "SAMPLE": F.min, "MAX": F.max}[name](label)


def solutions(store, group: Group, adaptive: bool = True, limits: Limits = Limits(), steps: list[JoinStep] | None = None) -> tuple[DataFrame, set[str]]:
    """The selected columns of a query, and which of them are made values instead of ids.

    Conditions, orders and sums read labels, since ids follow frequency; only the columns
    that they name are decoded for it.
    """
    found = bindings(store, group, adaptive, limits, steps)
    names = list(group.select or group.variables)
    made = {v for _, v in group.binds} | {a[3] for a in group.aggregates}
    conditions = [*group.filters, *(e for e, _ in group.binds)]
    wanted = {n for e in conditions for n in _NAMES.findall(e)} | {a[1] for a in group.aggregates if a[0] != "COUNT"}
    if not (group.aggregates or group.group_by):
        wanted |= {v for v, _ in group.order}
    labels = sorted(n for n in wanted if n in found.columns)
    found = _labelled(store, found, labels)
    as_label = lambda e: _NAMES.sub(lambda m: f"`{m[1]}__label`" if m[1] in labels else m[0], e)
    for e, v in group.binds:
        found = found.withColumn(v, F.expr(as_label(e)))
    for e in group.filters:
        found = found.filter(as_label(e))
    order = group.order
    if group.aggregates or group.group_by:
        found = found.groupBy(*group.group_by).agg(*(_aggregated(*a[:3]).alias(a[3]) for a in group.aggregates or [("COUNT", "", False, "_rows")]))
        for e in group.having:
            found = found.filter(e)
        labels = [v for v, _ in order if v not in made]
        found = _labelled(store, found, labels)
    if group.distinct:
        keep = [*names, *(f"{v}__label" for v, _ in order if v in labels)]
        found = found.select(*dict.fromkeys(keep)).distinct()
    if order:
        key = lambda v: F.col(f"{v}__label" if v in labels else v)
        found = found.orderBy(*(key(v).asc() if up else key(v).desc() for v, up in order))
    if group.offset:
        found = found.offset(group.offset)
    if group.limit is not None:
        found = found.limit(group.limit)
    return found.select(*names), made


def run(store, group: Group, adaptive: bool = True, limits: Limits = Limits(), steps: list[JoinStep] | None = None) -> DataFrame:
    """Answers of a query as labels: decoded once, at the end.

    A SELECT gives its columns, an ASK one row ``answer``, CONSTRUCT and DESCRIBE triples.
    """
    if group.form == "ask":
        return bindings(store, group, adaptive, limits, steps).limit(1).agg((F.count(F.lit(1)) > 0).alias("answer"))
    if group.form == "describe":
        return _described(store, group, adaptive, limits, steps)
    found, made = solutions(store, group, adaptive, limits, steps)
    out = decode_ids(found, store.ids(), [c for c in found.columns if c not in made])
    if group.form == "construct":
        term = lambda t: F.col(t.name) if t.is_var else F.lit(t.text)
        rows = F.array(*(F.struct(*(term(p.at(c)).alias(c) for c in "spo")) for p in group.template))
        return out.select(F.explode(rows).alias("x")).select("x.*").filter("s is not null and p is not null and o is not null").distinct()
    if group.order and all(v in out.columns for v, _ in group.order):
        out = out.orderBy(*(F.col(v).asc() if up else F.col(v).desc() for v, up in group.order))
    return out


def _described(store, group: Group, adaptive: bool, limits: Limits, steps: list[JoinStep] | None) -> DataFrame:
    """Triples out of and into the described nodes: by range scans where they are given, else joined to their bindings."""
    parts = [_inline(store, ["node"], [(t.text,) for t in group.described if not t.is_var])]
    if group.select:
        found, _ = solutions(store, group, adaptive, limits, steps)
        parts += [found.select(F.col(v).alias("node")) for v in group.select]
    nodes = reduce(DataFrame.union, parts).distinct()
    every = [scan_pattern(store, Pattern(*(Term(f"?{c}") for c in "spo")), v) for v in "so"]
    few = [r["node"] for r in nodes.limit(DESCRIBED + 1).collect()]
    if len(few) <= DESCRIBED:
        labels = [r["label"] for r in store.lookup_ids(few).collect()]
        scans = [(Pattern(Term(t), Term("?p"), Term("?o")), Pattern(Term("?s"), Term("?p"), Term(t)), i) for t, i in zip(labels, [store.id_of(t)[t] for t in labels])]
        rows = [x for out, into, i in scans for x in (scan_pattern(store, out).select(F.lit(i).cast("long").alias("s"), "p", "o"), scan_pattern(store, into).select("s", "p", F.lit(i).cast("long").alias("o")))]
    else:
        rows = [every[0].join(nodes.withColumnRenamed("node", "s"), "s").select("s", "p", "o"), every[1].join(nodes.withColumnRenamed("node", "o"), "o").select("s", "p", "o")]
    found = reduce(DataFrame.union, rows).distinct() if rows else every[0].limit(0)
    return decode_ids(found, store.ids(), ["s", "p", "o"])


def run_many(store, groups: list[Group], slots: int = 8, limits: Limits = Limits()) -> list[DataFrame]:
    """Several users' queries at once: each in a thread and a scheduler pool of its own.

    Slots are allotted by the tasks that the queries' largest scans ask for; a query that
    asks for less leaves the rest to the others. The allotment is the number of partitions
    of a query's own exchanges, and its threads in the driver.
    """
    store.id_of(*dict.fromkeys(c for g in groups for p in g.patterns for c in p.constants))
    asked = [max([1, *(lookup(store, p).regions for p in g.patterns)]) for g in groups]
    given = allot_slots(asked, slots)
    spark = store.spark

    def one(k: int) -> DataFrame:
        spark.sparkContext.setLocalProperty("spark.scheduler.pool", f"query-{k}")
        mine = replace(limits, max_threads=min(limits.max_threads, max(1, given[k])))
        return materialise(run(store, groups[k], limits=mine), "answer")

    with ThreadPoolExecutor(max(1, len(groups))) as pool:
        return [f.result() for f in [pool.submit(inheritable_thread_target(spark)(one), k) for k in range(len(groups))]]


def plan_table(store, name: str, group: Group, limits: Limits = Limits()) -> list[tuple]:
    """(query, step, variable, inputs, algorithm, place, resources) as planned on estimates alone."""
    state = []
    for k, p in enumerate(group.patterns):
        i = lookup(store, p)
        i.name = f"{k}"
        state.append(i)
    rows = []
    while (nxt := plan_next(state, limits)) is not None:
        step, inputs = nxt
        rows.append((name, len(rows), ",".join(step.variables), " ".join(step.inputs), step.algorithm, step.place, step.resources))
        out = fold(inputs)
        out.name = "(" + " ".join(step.inputs) + ")"
        state = [i for i in state if i not in inputs] + [out]
    return rows
