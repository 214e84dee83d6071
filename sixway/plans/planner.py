"""Choices for each join: the order to scan, estimates, algorithm, place, resources, and the next join.

The numbers come from the twelve statistics tables, or from the patterns' own ranges in a store
that hasn't built them. Only point lookups, counts and region counts reach the driver.
"""

from __future__ import annotations

import math
from dataclasses import dataclass, field

from ..operators.stats import PERMS
from .algebra import Pattern


@dataclass(frozen=True)
class Limits:
    """Parameters of the adaptive executor; costs are seconds for a row."""

    min_bindings: int = 100
    max_threads: int = 60
    central_rows: int = 200_000
    central_output: int = 2_000_000
    startup: float = 2.0
    seek: float = 0.05
    per_row: float = 2e-6
    shuffle_row: float = 4e-6
    sort_row: float = 2e-7


def choose_permutation(pattern: Pattern, join_var: str | None = None) -> str:
    """The order whose prefix is what is bound, and whose next element is the join variable.

    Remaining ties go to the first name in alphabetical order.
    """
    bound = pattern.bound
    want = pattern.position(join_var) if join_var in pattern.variables else None
    fitting = [p for p in PERMS if frozenset(p[: len(bound)]) == bound]
    return min(fitting, key=lambda p: (want is not None and len(bound) < 3 and p[len(bound)] != want, p))


@dataclass
class Input:
    """A join's input: an index scan or an intermediate result, with what is known about it."""

    name: str
    variables: tuple[str, ...]
    rows: float
    bindings: dict[str, float] = field(default_factory=dict)
    pattern: Pattern | None = None
    regions: int = 1

    @property
    def ordered(self) -> bool:
        return self.pattern is not None


def lookup(store, pattern: Pattern) -> Input:
    """Exact rows and bindings of a pattern, and the regions that it spans in its order."""
    known = store.id_of(*pattern.constants)
    if any(c not in known for c in pattern.constants):
        return Input(str(pattern), pattern.variables, 0, dict.fromkeys(pattern.variables, 0), pattern, 0)
    perm = choose_permutation(pattern)
    regions = len(store.spanned(perm, tuple(known[pattern.at(c).text] for c in perm[: len(pattern.bound)])))
    rows, binds = measured(store, pattern)
    return Input(str(pattern), pattern.variables, rows, binds, pattern, regions)


def measured(store, pattern: Pattern) -> tuple[float, dict[str, float]]:
    """Exact rows and bindings of a pattern, from the sorted statistics or, where none are built, from its range; no order is built for it."""
    known = store.id_of(*pattern.constants)
    vars_ = pattern.variables
    if any(c not in known for c in pattern.constants):
        return 0, dict.fromkeys(vars_, 0)
    ids = {c: known[pattern.at(c).text] for c in pattern.bound}
    bound = "".join(c for c in "spo" if c in ids)
    rows: float = 0
    binds: dict[str, float] = {}
    if len(bound) == 3:
        rows = store.holding(ids).limit(1).count()
    elif len(bound) == 2:
        perm = next(p for p in PERMS if frozenset(p[:2]) == frozenset(bound))
        rows = store.count_of(perm, ids[perm[0]], ids[perm[1]])
        binds = dict.fromkeys(vars_, rows)
    elif len(bound) == 1:
        for c in "spo":
            if c not in ids:
                third = next(x for x in "spo" if x not in (bound, c))
                n, mean = store.single_of(bound + c + third, ids[bound])
                binds[pattern.at(c).name] = n
                rows = round(n * mean)
    else:
        rows = store.encoded().count()
        for c in "spo":
            binds[pattern.at(c).name] = store.distinct_of(c)
    return rows, binds


def join_cardinality(a: Input, b: Input, variables: list[str]) -> float:
    """Output rows of a join: product over the larger number of bindings, for each shared variable."""
    rows = a.rows * b.rows
    for v in variables:
        rows /= max(a.bindings.get(v, 1), b.bindings.get(v, 1), 1)
    return rows


def choose_algorithm(inputs: list[Input]) -> str:
    """Merge if every input is an ordered scan, else sort-merge."""
    return "merge" if all(i.ordered for i in inputs) else "sort-merge"


def threads(bindings: float, limits: Limits = Limits()) -> int:
    """Threads of a central join: one for every full minimum of bindings, one at least, up to the cap."""
    return max(1, min(limits.max_threads, int(bindings // limits.min_bindings)))


def map_tasks(inputs: list[Input]) -> int:
    """Tasks of a distributed join: the regions of its largest scan."""
    return max([1, *(i.regions for i in inputs)])


def join_cost(inputs: list[Input], algorithm: str, place: str, limits: Limits = Limits()) -> float:
    """Modelled seconds of a join."""
    total = sum(i.rows for i in inputs)
    work = total * limits.per_row
    if algorithm == "sort-merge":
        work += sum(i.rows * (limits.shuffle_row + limits.sort_row * math.log2(max(i.rows, 2))) for i in inputs if not i.ordered)
    if place == "central":
        most = max([0, *(max(i.bindings.values(), default=i.rows) for i in inputs)])
        return limits.seek * len(inputs) + work / threads(most, limits)
    return limits.startup + work / map_tasks(inputs)


def choose_place(inputs: list[Input], algorithm: str, limits: Limits = Limits()) -> str:
    """One machine or the cluster, whichever is cheaper; one machine only for bounded inputs."""
    if sum(i.rows for i in inputs) > limits.central_rows:
        return "distributed"
    return min(("central", "distributed"), key=lambda p: join_cost(inputs, algorithm, p, limits))


@dataclass(frozen=True)
class JoinStep:
    variables: tuple[str, ...]
    inputs: tuple[str, ...]
    algorithm: str
    place: str
    resources: int
    estimate: float
    cost: float
    rows: int | None = None  #: true rows, once the join has run


def plan_next(state: list[Input], limits: Limits = Limits()) -> tuple[JoinStep, list[Input]] | None:
    """The cheapest next join and its inputs, or None if one input is left.

    For each shared variable the candidate joins all inputs that have it; if that would
    explode, its two smallest. The score adds the cost of writing the estimated output.
    """
    if len(state) < 2:
        return None
    best = None
    shared = sorted({v for i in state for v in i.variables if sum(v in j.variables for j in state) > 1})
    for v in shared:
        have = sorted((i for i in state if v in i.variables), key=lambda i: (i.rows, i.name))
        for inputs in {2: have[:2], len(have): have}.values():
            out = fold(inputs)
            algorithm = choose_algorithm(inputs)
            place = choose_place(inputs, algorithm, limits)
            cost = join_cost(inputs, algorithm, place, limits)
            score = (cost + out.rows * limits.shuffle_row, -len(inputs), v)
            if best is None or score < best[0]:
                most = max(max(i.bindings.get(v, i.rows), 0) for i in inputs)
                n = threads(most, limits) if place == "central" else map_tasks(inputs)
                step = JoinStep((v,), tuple(i.name for i in inputs), algorithm, place, n, out.rows, cost)
                best = (score, step, inputs)
    if best is None:  # nothing shared: a flagged cross product of the two smallest
        inputs = sorted(state, key=lambda i: (i.rows, i.name))[:2]
        out = fold(inputs)
        return JoinStep((), tuple(i.name for i in inputs), "cross", "distributed", map_tasks(inputs), out.rows, join_cost(inputs, "sort-merge", "distributed", limits)), inputs
    return best[1], best[2]


def fold(inputs: list[Input]) -> Input:
    """Estimated result of joining inputs one after another on all that they share."""
    out = inputs[0]
    for i in inputs[1:]:
        common = [v for v in i.variables if v in out.variables]
        rows = join_cardinality(out, i, common)
        names = tuple(dict.fromkeys(out.variables + i.variables))
        binds = {v: min([rows, *(x.bindings[v] for x in (out, i) if v in x.bindings)]) for v in names}
        out = Input(f"({out.name} + {i.name})", names, rows, binds)
    return out


def split_key_space(histogram: list[tuple[int, int]], parts: int, minimum: int) -> list[tuple[int, int, int]]:
    """Greedy ranges (first key, last key, bindings) of an ordered histogram (key, bindings).

    A range closes when it has its share and the rest still suffices for another one.
    """
    total = sum(n for _, n in histogram)
    target = -(-total // max(parts, 1))
    out: list[tuple[int, int, int]] = []
    first = None
    load = 0
    left = total
    for key, n in histogram:
        first = key if first is None else first
        load += n
        left -= n
        if load >= target and left >= minimum and len(out) < parts - 1:
            out.append((first, key, load))
            first, load = None, 0
    if first is not None:
        out.append((first, histogram[-1][0], load))
    return out


def allot_slots(requests: list[int], slots: int) -> list[int]:
    """Slots of concurrent joins: what they ask for while it fits, else shares in proportion, one at least."""
    total = sum(requests)
    if total <= slots:
        return list(requests)
    exact = [slots * r / total for r in requests]
    given = [max(1, math.floor(x)) for x in exact]
    rest = slots - sum(given)
    for k in sorted(range(len(requests)), key=lambda k: (math.floor(exact[k]) - exact[k], k)):
        if rest > 0 and given[k] < requests[k]:
            given[k] += 1
            rest -= 1
    while rest < 0:  # the guaranteed single slots have to come from the largest shares
        k = max(range(len(given)), key=lambda k: (given[k], -k))
        if given[k] == 1:
            break
        given[k] -= 1
        rest += 1
    return given


def region_rows(startup_s: float, rows_per_s: float, factor: float = 10.0) -> int:
    """Rows of a region that make a task's work outweigh its start by ``factor``."""
    return math.ceil(startup_s * rows_per_s * factor)
