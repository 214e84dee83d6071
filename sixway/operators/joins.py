"""Joins of pattern scans: merge, sort-merge, over regions, central, and the rivals."""

from __future__ import annotations

from concurrent.futures import ThreadPoolExecutor

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans.algebra import Pattern
from ..plans.planner import Limits, choose_permutation, split_key_space, threads
from .indexes import KEY, set_bucket_ordering
from .ranges import region_of

#: Beyond any id.
OPEN = 1 << 62


def _empty(store, pattern: Pattern) -> DataFrame:
    names = pattern.variables or ("_exists",)
    return store.spark.createDataFrame([], ", ".join(f"`{v}` long" for v in names))


def _constants(store, pattern: Pattern) -> dict[str, int] | None:
    known = store.id_of(*pattern.constants)
    if any(c not in known for c in pattern.constants):
        return None
    return {c: known[pattern.at(c).text] for c in pattern.bound}


def _bind(rows: DataFrame, pattern: Pattern, place: dict[str, str], more: tuple[str, ...] = ()) -> DataFrame:
    """Columns of triples to columns of variables; a repeated variable needs equal values."""
    out = {}
    for c in "spo":
        t = pattern.at(c)
        if t.is_var:
            if t.name in out:
                rows = rows.filter(F.col(out[t.name]) == F.col(place[c]))
            else:
                out[t.name] = place[c]
    if not out:
        return rows.select(F.lit(1).cast("long").alias("_exists"), *more)
    return rows.select(*(F.col(k).alias(v) for v, k in out.items()), *more)


def scan_pattern(store, pattern: Pattern, join_var: str | None = None, more: tuple[str, ...] = ()) -> DataFrame:
    """Bindings of one pattern by one range scan of the fitting order.

    The bound elements are a prefix of the key and stay plain comparisons, so they reach the
    files' statistics; the manifest cuts the list of files down to the spanned regions before that.
    """
    ids = _constants(store, pattern)
    if ids is None:
        return _empty(store, pattern)
    perm = choose_permutation(pattern, join_var)
    rows = store.index(perm)
    if ids:
        prefix = tuple(ids[perm[i]] for i in range(len(ids)))
        marks = store.marks(perm)
        rows = rows.filter(F.col("z").isin([marks[r.region_id] for r in store.spanned(perm, prefix)]))
        for key, value in zip(KEY, prefix):
            rows = rows.filter(F.col(key) == value)
    return _bind(rows, pattern, dict(zip(perm, KEY)), more)


def bucket_scan(store, pattern: Pattern, var: str) -> DataFrame:
    """Bindings of a pattern from the merge layout, ordered by ``var`` inside buckets."""
    ids = _constants(store, pattern)
    if ids is None:
        return _empty(store, pattern)
    if "p" not in ids:
        raise ValueError("the merge layout needs a bound predicate")
    rows = store.spark.table(store.bucketed(pattern.position(var)))
    for c, v in ids.items():
        rows = rows.filter(F.col(c) == v)
    return _bind(rows, pattern, {c: c for c in "spo"})


def _chain(frames: list[DataFrame], hint: str | None) -> DataFrame:
    out = frames[0]
    for f in frames[1:]:
        on = [c for c in out.columns if c in f.columns and c != "_exists"]
        if not on:
            out = out.crossJoin(f)
        else:
            out = out.join(f.hint(hint) if hint else f, on)
    return out


def merge_join(store, patterns: list[Pattern], var: str) -> DataFrame:
    """Multi-way merge join of scans on one variable: no exchange and no sort in the merge layout."""
    set_bucket_ordering(store.spark)
    return _chain([bucket_scan(store, p, var) for p in patterns], "merge")


def sort_merge_join(store, intermediates: list[DataFrame], patterns: list[Pattern], var: str) -> DataFrame:
    """Sort-merge join: only unordered intermediates are exchanged, to the buckets of the scans."""
    set_bucket_ordering(store.spark)
    return _chain([bucket_scan(store, p, var) for p in patterns] + intermediates, "merge")


def hash_join(store, patterns: list[Pattern]) -> DataFrame:
    """The predecessor's way: scans joined by hash, both sides shuffled."""
    return _chain([scan_pattern(store, p) for p in patterns], "shuffle_hash")


def broadcast_join(store, small: Pattern, rest: list[Pattern], limit: int) -> DataFrame:
    """A small input sent to all tasks, after a check of its size; beyond ``limit`` rows a sort-merge."""
    first = scan_pattern(store, small)
    fits = first.limit(limit + 1).count() <= limit
    out = scan_pattern(store, rest[0])
    on = [c for c in first.columns if c in out.columns]
    out = out.join(F.broadcast(first) if fits else first.hint("merge"), on)
    return _chain([out] + [scan_pattern(store, p) for p in rest[1:]], None)


def bind_join(store, few: DataFrame, pattern: Pattern, var: str, limit: int = 1000) -> DataFrame:
    """Few bindings pushed into the scan as a list of keys; beyond ``limit`` an ordinary join."""
    keys = [r[0] for r in few.select(var).distinct().limit(limit + 1).collect()]
    scan = scan_pattern(store, pattern, var)
    if len(keys) <= limit:
        scan = scan.filter(F.col(var).isin(keys))
    return few.join(scan, [c for c in few.columns if c in scan.columns])


def spanned_regions(store, pattern: Pattern, var: str | None = None) -> list:
    """Regions that a pattern's range spans in the order that suits the variable."""
    ids = _constants(store, pattern)
    if ids is None:
        return []
    perm = choose_permutation(pattern, var)
    return store.spanned(perm, tuple(ids[perm[i]] for i in range(len(ids))))


def largest_scan(store, patterns: list[Pattern], var: str | None = None) -> int:
    """Position of the pattern whose range spans most regions, by rows where equal, the first of equals."""
    sizes = [(len(r), sum(x.rows for x in r)) for r in (spanned_regions(store, p, var) for p in patterns)]
    return max(range(len(patterns)), key=lambda k: (sizes[k], -k))


def region_bounds(store, pattern: Pattern, var: str) -> list[tuple[int, int, int]]:
    """(region, least, greatest value of the variable) along the pattern's range; ends may be open."""
    ids = _constants(store, pattern) or {}
    perm = choose_permutation(pattern, var)
    prefix = tuple(ids[perm[i]] for i in range(len(ids)))
    d = len(prefix)
    if d == 3 or perm[d] != pattern.position(var):
        raise ValueError("the scan isn't in the order of the variable")
    return [(r.region_id, r.lo[d] if r.lo[:d] == prefix else -OPEN, r.hi[d] if r.hi[:d] == prefix else OPEN) for r in store.spanned(perm, prefix)]


def region_merge_join(store, inputs: list[Pattern | DataFrame], var: str, largest: int | None = None) -> DataFrame:
    """Join over the regions of the largest scan, which stays where it lies; a task for each region.

    Every other input, a scan or an intermediate result, passes one exchange to the regions
    that can hold its value of the variable. The regions are cut by whole keys, so a value
    with very many rows spans several of them: the other inputs' rows go to each, the rows of
    the largest scan to none but their own, and every pair meets exactly once.
    """
    set_bucket_ordering(store.spark)
    scans = [k for k, x in enumerate(inputs) if isinstance(x, Pattern)]
    if largest is None:
        largest = scans[largest_scan(store, [inputs[k] for k in scans], var)]
    first = inputs[largest]
    if _constants(store, first) is None:
        return _chain([_empty(store, first), *(scan_pattern(store, x, var) if isinstance(x, Pattern) else x for k, x in enumerate(inputs) if k != largest)], None)
    bounds = region_bounds(store, first, var)
    marks = store.marks(choose_permutation(first, var))
    own = F.split(F.lit(",".join(str(marks[r]) for r, *_ in bounds)), ",").cast("array<long>")
    out = scan_pattern(store, first, var, ("z",))
    for k, x in enumerate(inputs):
        if k == largest:
            continue
        rows = scan_pattern(store, x, var) if isinstance(x, Pattern) else x
        low = region_of([F.col(var)], [(hi + 1,) for _, _, hi in bounds[:-1]])
        high = region_of([F.col(var)], [(lo,) for _, lo, _ in bounds[1:]])
        sent = rows.select("*", low.alias("_low"), high.alias("_high")).filter("_low <= _high")
        sent = sent.select(*rows.columns, F.explode(F.transform(F.sequence("_low", "_high"), lambda r: F.element_at(own, r + 1))).alias("z"))
        out = out.join(sent.hint("merge"), ["z", var, *(c for c in out.columns if c in rows.columns and c != var)])
    return out.drop("z")


class TooLarge(ValueError):
    """An input or the output of a central join is beyond its bound."""


def _merge_ranges(left: dict[str, np.ndarray], right: dict[str, np.ndarray], on: list[str]) -> dict[str, np.ndarray]:
    """Merge join of two sorted ranges on the first key; further shared columns are compared."""
    a, b = left[on[0]], right[on[0]]
    lo, hi = np.searchsorted(b, a, "left"), np.searchsorted(b, a, "right")
    n = hi - lo
    i = np.repeat(np.arange(len(a)), n)
    j = np.repeat(lo, n) + np.arange(n.sum()) - np.repeat(np.cumsum(n) - n, n)
    keep = np.ones(len(i), bool)
    for c in on[1:]:
        keep &= left[c][i] == right[c][j]
    i, j = i[keep], j[keep]
    return {c: v[i] for c, v in left.items()} | {c: v[j] for c, v in right.items() if c not in left}


def _fetch(store, source: Pattern | DataFrame | pa.Table, var: str, limits: Limits) -> dict[str, np.ndarray]:
    """A bounded input as columns sorted by the variable."""
    if isinstance(source, pa.Table):
        table = source
    else:
        rows = scan_pattern(store, source, var) if isinstance(source, Pattern) else source
        table = rows.limit(limits.central_rows + 1).toArrow()
    if table.num_rows > limits.central_rows:
        raise TooLarge(f"an input has more than {limits.central_rows} rows")
    order = np.argsort(table[var].to_numpy(), kind="stable")
    return {c: table[c].to_numpy()[order] for c in table.column_names}


def central_table(store, inputs: list[Pattern | DataFrame | pa.Table], var: str, limits: Limits = Limits(), n_threads: int | None = None) -> pa.Table:
    """Join on one machine: the variable's key space is split over threads, each range is merged.

    Inputs are checked against ``central_rows`` before they are brought over, and the output
    against ``central_output``, counted from the inputs' histograms, before it is made.
    """
    sides = [_fetch(store, x, var, limits) for x in inputs]
    histograms = [np.unique(s[var], return_counts=True) for s in sides]
    common = histograms[0][0]
    for keys, _ in histograms[1:]:
        common = np.intersect1d(common, keys, assume_unique=True)
    load = np.ones(len(common))
    for keys, sizes in histograms:
        load *= sizes[np.searchsorted(keys, common)]
    if load.sum() > limits.central_output:
        raise TooLarge(f"the output may have {load.sum():.0f} rows")
    sides = [{c: v[np.isin(s[var], common)] for c, v in s.items()} for s in sides]
    n = n_threads or threads(max(len(keys) for keys, _ in histograms), limits)
    widest_keys, widest_sizes = max(histograms, key=lambda h: h[1].sum())
    ranges = split_key_space(list(zip(common.tolist(), widest_sizes[np.searchsorted(widest_keys, common)].tolist())), n, limits.min_bindings) or [(0, 0, 0)]
    edges = [-OPEN, *(r[0] for r in ranges[1:]), OPEN]

    def one(k: int) -> dict[str, np.ndarray]:
        part = []
        for s in sides:
            i, j = np.searchsorted(s[var], [edges[k], edges[k + 1]])
            part.append({c: v[i:j] for c, v in s.items()})
        out = part[0]
        for p in part[1:]:
            out = _merge_ranges(out, p, [var, *(c for c in out if c in p and c != var)])
        return out

    with ThreadPoolExecutor(n) as pool:
        parts = list(pool.map(one, range(len(edges) - 1)))
    return pa.table({c: np.concatenate([p[c] for p in parts]).astype(np.int64) for c in parts[0]})


def central_join(store, patterns: list[Pattern], var: str, limits: Limits = Limits()) -> DataFrame:
    """The central join as rows; :class:`TooLarge` tells the caller to join on the cluster instead."""
    return store.spark.createDataFrame(central_table(store, patterns, var, limits))
