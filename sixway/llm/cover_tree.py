"""Exact top-k inner products by dual-tree search over cover trees.

Vectors and queries are dealt to cells around pivots: the top of both trees. A cell is cut
into blocks of bounded size, and a task searches one block of queries in one block of
vectors, with a cover tree over each. A pair of nodes is pruned when even the best product
that both covering radii allow stays below the worst kth score of the queries below the
query node. Each query first searches a block of its own cell, which gives it a bound;
then pairs of cells are pruned by their radii against the worst bound of the query cell,
and a query goes only to those of the remaining cells that its own bound allows.

Identical vectors have identical products with any query, so of each such group only the
k + 1 smallest ids can ever be asked for; the rest is set aside exactly, not sampled.
Repeated rows, equal in id and vector, are one row before that cut and before the search.

Defined results: vectors that are null, empty, or hold a null or non-finite component take
no part; vectors of another length are never compared; ties go to the smaller id; a query
with fewer candidates than k returns them all; other columns are ignored; repeated rows
give the same result as one row (the SQL twin counts rows, so it repeats neighbours there;
it is the same wherever no row is repeated); an id with several vectors takes part with each
of them, and appears once for each different score. Scores are exact while they stay below
2**63.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from .shared import drop, stage


@dataclass(frozen=True)
class TopK:
    """``pivots`` bounds the sample that deals vectors to cells.

    ``block`` is the least and ``most`` the greatest number of rows in a block; in between, blocks
    grow with the table, so that rows are sent to fewer partners.
    """

    k: int = 20
    block: int = 4096
    most: int = 65536
    pivots: int = 512
    leaf: int = 48

    def rows(self, n: int, parts: int) -> int:
        """Rows of a block of a table of ``n`` rows that should have about ``parts`` blocks."""
        return max(self.block, min(self.most, n // parts))


#: Score of no entry; its negative is a number too.
NONE = -(2**63) + 1
#: Most children of a tree node.
FAN = 64


class CoverTree:
    """Nodes in arrays: centre row, covering radius, children or points.

    Below a node of cover radius r the children's centres lie further than r / 2 apart and
    within r of the node's centre; a node with at most ``leaf`` points keeps them as a leaf.
    """

    def __init__(self, exact: np.ndarray, leaf: int):
        self.exact = exact
        self.points = points = exact.astype(float)
        self.centre: list[int] = []
        self.radius: list[float] = []
        self.children: list[list[int]] = []
        self.rows: list[np.ndarray] = []
        self.below: list[np.ndarray] = []
        if len(points):
            self._grow(np.arange(len(points)), 0, leaf)
        self.centres = points[self.centre] if len(points) else points
        self.radii = np.array(self.radius)
        self.inner = np.array([bool(c) for c in self.children], bool)

    def _distance(self, rows: np.ndarray, c: int) -> np.ndarray:
        d = self.points[rows] - self.points[c]
        return np.sqrt((d * d).sum(axis=1))

    def _grow(self, rows: np.ndarray, centre: int, leaf: int) -> int:
        node = len(self.centre)
        far = self._distance(rows, centre)
        cover = float(far.max())
        self.centre.append(centre)
        self.radius.append(cover)
        self.children.append([])
        self.rows.append(rows)
        self.below.append(rows)
        if len(rows) <= leaf or cover == 0:
            return node
        # each further centre is a point that no centre covers within half the radius, until all are covered
        nearest, owner, kids = far.copy(), np.zeros(len(rows), np.int64), [centre]
        while len(kids) < FAN and len(kids) * leaf < 2 * len(rows):
            uncovered = np.flatnonzero(nearest > cover / 2)
            if not len(uncovered):
                break
            kids.append(int(rows[uncovered[len(uncovered) // 2]]))
            d = self._distance(rows, kids[-1])
            closer = d < nearest
            owner[closer] = len(kids) - 1
            nearest = np.minimum(nearest, d)
        if len(kids) == 1:
            return node
        self.rows[node] = rows[:0]
        for i, c in enumerate(kids):
            own = rows[owner == i]
            if len(own):
                if len(own) == len(rows):  # nothing was divided
                    self.rows[node] = rows
                    return node
                self.children[node].append(self._grow(own, c, leaf))
        return node


class Best:
    """The k best different (score, smaller id first) of each query of a group."""

    def __init__(self, n: int, k: int, floor: np.ndarray):
        self.k = k
        self.score = np.full((n, k), NONE, np.int64)
        self.id = np.full((n, k), np.iinfo(np.int64).max)
        self.floor = floor

    def worst(self, rows: np.ndarray) -> int:
        """The score below which nothing can help any of these queries."""
        return int(np.maximum(self.score[rows, -1], self.floor[rows]).min())

    def add(self, rows: np.ndarray, scores: np.ndarray, ids: np.ndarray) -> None:
        """Enter new scores (one row for each query); only those that reach a query's kth are sorted."""
        able = (scores >= self.score[rows, -1][:, None]) & (scores > NONE)
        if scores.shape[1] > 4 * self.k and able.sum(axis=1).max() > 2 * self.k:
            able &= scores >= np.partition(scores, -self.k, axis=1)[:, -self.k][:, None]
        count = able.sum(axis=1)
        if not count.any():
            return
        busy = count > 0
        rows, scores, able = rows[busy], scores[busy], able[busy]
        at = np.argsort(~able, axis=1, kind="stable")[:, : count.max()]
        s = np.concatenate((self.score[rows], np.where(np.take_along_axis(able, at, 1), np.take_along_axis(scores, at, 1), NONE)), axis=1)
        i = np.concatenate((self.id[rows], ids[at]), axis=1)
        order = np.lexsort((i, -s), axis=1)
        a, b = np.take_along_axis(s, order, 1), np.take_along_axis(i, order, 1)
        again = (a[:, 1:] == a[:, :-1]) & (b[:, 1:] == b[:, :-1]) & (a[:, 1:] > NONE)
        if again.any():  # vectors of one id with the same product are one entry
            np.put_along_axis(s, order[:, 1:], np.where(again, NONE, a[:, 1:]), 1)
            order = np.lexsort((i, -s), axis=1)
        order = order[:, : self.k]
        self.score[rows] = np.take_along_axis(s, order, 1)
        self.id[rows] = np.take_along_axis(i, order, 1)


def highest(centre: np.ndarray, radius: float, others: np.ndarray, radii: np.ndarray) -> np.ndarray:
    """No less than any product of a vector within ``radius`` of ``centre`` and one within ``radii`` of ``others``."""
    norm, norms = np.sqrt((centre**2).sum()), np.sqrt((others**2).sum(axis=1))
    spare = 1e-9 * (norm + radius) * (norms + radii) + 1e-6  # what rounding can take away
    return others @ centre + radius * norms + radii * (norm + radius) + spare


def _products(q: np.ndarray, p: np.ndarray) -> np.ndarray:
    """Exact integer products: in floating point while that is exact, else in 64-bit integers."""
    if np.abs(q).max(initial=0) * np.abs(p).max(initial=0) * q.shape[1] < 2**52:
        return (q.astype(float) @ p.astype(float).T).astype(np.int64)
    return q @ p.T


@dataclass
class Work:
    """Point products that were computed, and pairs of nodes that were pruned above the query leaves."""

    products: int = 0
    pruned: int = 0


def dual_search(queries: CoverTree, query_ids: np.ndarray, points: CoverTree, ids: np.ndarray, best: Best) -> Work:
    """Search all pairs of both trees that can't be pruned.

    A query node prunes the open nodes of the other tree for all queries below it, opens
    those wider than itself, and hands what remains to its children.
    """
    work = Work()
    if not len(query_ids) or not len(ids):
        return work
    open_pairs = [(0, np.array([0]))]
    while open_pairs:
        q, nodes = open_pairs.pop()
        centre, radius, rows = queries.centres[q], queries.radii[q], queries.below[q]
        if not queries.children[q]:
            _search_leaf(queries, q, query_ids, points, ids, best, nodes, work)
            continue
        while len(nodes):
            near = highest(centre, radius, points.centres[nodes], points.radii[nodes]) >= best.worst(rows)
            work.pruned += int((~near).sum())
            nodes = nodes[near]
            wide = points.inner[nodes] & (points.radii[nodes] > radius)
            if not wide.any():
                break
            nodes = np.concatenate((nodes[~wide], *(points.children[n] for n in nodes[wide]))).astype(np.int64)
        if len(nodes):
            open_pairs += [(child, nodes) for child in reversed(queries.children[q])]
    return work


def _search_leaf(queries: CoverTree, q: int, query_ids: np.ndarray, points: CoverTree, ids: np.ndarray, best: Best, open_nodes: np.ndarray, work: Work) -> None:
    """The queries of one leaf: open nodes from the most promising on, then their points."""
    rows, centre, radius = queries.rows[q], queries.centres[q], queries.radii[q]
    tops, leaves = [np.zeros(0)], [np.zeros(0, np.int64)]
    while len(open_nodes):
        top = highest(centre, radius, points.centres[open_nodes], points.radii[open_nodes])
        near = top >= best.worst(rows)
        top, open_nodes = top[near], open_nodes[near]
        inner = points.inner[open_nodes]
        tops.append(top[~inner])
        leaves.append(open_nodes[~inner])
        open_nodes = np.array([c for n in open_nodes[inner].tolist() for c in points.children[n]], np.int64)
    top, waiting = np.concatenate(tops), np.concatenate(leaves)
    order = np.argsort(-top, kind="stable")
    top, waiting, at = top[order], waiting[order].tolist(), 0
    while at < len(waiting):
        worst = best.worst(rows)
        if top[at] < worst:
            break
        take: list[np.ndarray] = []
        size = 0
        while at < len(waiting) and size < 1024 and top[at] >= worst:
            take.append(points.rows[waiting[at]])
            size += len(take[-1])
            at += 1
        cand = np.concatenate(take)
        scores = _products(queries.exact[rows], points.exact[cand])
        scores[query_ids[rows][:, None] == ids[cand][None, :]] = NONE
        work.products += scores.size
        best.add(rows, scores, ids[cand])


def integer_vectors(vectors: DataFrame, id_col: str, vec_col: str, scale: int) -> DataFrame:
    """(vec_id, v array<long>): floor(scale * component) of every vector without null or non-finite parts."""
    v = F.col(vec_col)
    sound = v.isNotNull() & (F.size(v) > 0) & ~F.exists(v, lambda x: x.isNull() | F.isnan(x) | (F.abs(x) == float("inf")))
    return vectors.filter(sound).select(F.col(id_col).cast("long").alias("vec_id"), F.transform(v, lambda x: F.floor(x.cast("double") * scale)).alias("v"))


def _pivots(points: DataFrame, n: int, how: TopK) -> dict[int, tuple[np.ndarray, np.ndarray]]:
    """At most ``pivots`` vectors that deal the rest to cells: for each length their numbers and components."""
    wanted = max(1, min(how.pivots, -(-n // how.block)))
    rows = [np.array(r["v"], float) for r in points.orderBy(F.xxhash64("vec_id"), "vec_id").limit(wanted).collect()]
    return {d: (np.array([k for k, r in enumerate(rows) if len(r) == d], np.int32), np.array([r for r in rows if len(r) == d])) for d in {len(r) for r in rows}}


def _matrix(vectors) -> np.ndarray:
    return np.array(list(vectors), np.int64)


def top_k(points: DataFrame, queries: DataFrame, how: TopK = TopK()) -> DataFrame:
    """(query_id, rank, vec_id, score) for every row of ``queries`` against all ``points`` but itself.

    Both are (vec_id, v array<long>); repeated rows count once.
    """
    spark = points.sparkSession
    schema = "query_id long, vec_id long, score long"
    points, queries = points.dropDuplicates(["vec_id", "v"]), queries.dropDuplicates(["vec_id", "v"])
    same = Window.partitionBy("v").orderBy("vec_id")
    slim = points.withColumn("nth", F.row_number().over(same)).filter(F.col("nth") <= how.k + 1).drop("nth")
    n = slim.count()
    if not n:
        return spark.createDataFrame([], "query_id long, rank int, vec_id long, score long")
    pivots = spark.sparkContext.broadcast(_pivots(points, n, how))  # bounded by ``pivots``

    def deal(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for pdf in batches:
            dim = np.array([len(v) for v in pdf["v"]], np.int32)
            home, away = np.zeros(len(pdf), np.int32), np.full(len(pdf), np.inf)
            for d, (numbers, cs) in pivots.value.items():
                at = np.flatnonzero(dim == d)
                if len(at):
                    x = _matrix(pdf["v"].iloc[at]).astype(float)
                    nearest = ((cs**2).sum(axis=1) - 2 * (x @ cs.T)).argmin(axis=1)
                    home[at], away[at] = numbers[nearest], np.sqrt(((x - cs[nearest]) ** 2).sum(axis=1))
            yield pdf.assign(home=home, away=away, dim=dim)

    dealt_schema = "vec_id long, v array<long>, home int, away double, dim int"
    placed = stage(spark, slim.mapInPandas(deal, dealt_schema), "placed")
    asked = stage(spark, queries.mapInPandas(deal, dealt_schema), "asked")

    def cells(dealt: DataFrame, rows: int) -> dict[tuple[int, int], tuple[int, float]]:
        """Blocks and radius of each cell; a cell for each pivot and vector length."""
        return {(r["home"], r["dim"]): (-(-r["n"] // rows), r["far"]) for r in dealt.groupBy("home", "dim").agg(F.count(F.lit(1)).alias("n"), F.max("away").alias("far")).collect()}

    held, sought = cells(placed, how.rows(n, 64)), cells(asked, how.rows(asked.count(), 16))

    def in_blocks(dealt: DataFrame, of: dict, seed: int) -> DataFrame:
        table = spark.createDataFrame([(*k, b) for k, (b, _) in of.items()], "home int, dim int, blocks int")
        return dealt.join(F.broadcast(table), ["home", "dim"]).withColumn("part", F.pmod(F.xxhash64("vec_id", F.lit(seed)), "blocks").cast("int"))

    def search(left: pd.DataFrame, right: pd.DataFrame) -> pd.DataFrame:
        if not len(left) or not len(right):
            return pd.DataFrame({"query_id": [], "vec_id": [], "score": []}).astype("int64")
        qid, pid = left["vec_id"].to_numpy(), right["vec_id"].to_numpy()
        best = Best(len(left), how.k, left["floor"].to_numpy())
        dual_search(CoverTree(_matrix(left["v"]), how.leaf), qid, CoverTree(_matrix(right["v"]), how.leaf), pid, best)
        row, col = np.nonzero(best.score > NONE)
        return pd.DataFrame({"query_id": qid[row], "vec_id": best.id[row, col], "score": best.score[row, col]})

    keys = ["home", "part", "dim", "cell", "block"]

    def run(routed: DataFrame, pairs: DataFrame) -> DataFrame:
        """Search routed queries (with cell and block) in the blocks of the cells that ``pairs`` (home, dim, cell, parts) names."""
        vectors = in_blocks(placed, held, 5).select(F.col("home").alias("cell"), "dim", F.col("part").alias("block"), "vec_id", "v")
        sent = vectors.join(F.broadcast(pairs), ["cell", "dim"]).select("home", F.explode(F.sequence(F.lit(0), F.col("parts") - 1)).alias("part"), "dim", "cell", "block", "vec_id", "v")
        return routed.groupBy(*keys).cogroup(sent.groupBy(*keys)).applyInPandas(search, schema)

    def ranked(found: DataFrame) -> DataFrame:
        # vectors of one query id would repeat a candidate
        order = Window.partitionBy("query_id").orderBy(F.desc("score"), "vec_id")
        return found.distinct().withColumn("rank", F.row_number().over(order)).filter(F.col("rank") <= how.k)

    pair_schema = "home int, dim int, cell int, parts int"
    own = [(h, d, h, b) for (h, d), (b, _) in sought.items() if (h, d) in held]
    mine = in_blocks(asked, sought, 7).withColumn("cell", F.col("home"))
    # one block of the own cell is enough for a bound
    first_block = F.pmod(F.xxhash64("vec_id", F.lit(5)), "blocks").cast("int")
    cell_blocks = spark.createDataFrame([(h, d, b) for (h, d), (b, _) in held.items()], "home int, dim int, blocks int")
    start = mine.drop("blocks").join(F.broadcast(cell_blocks), ["home", "dim"]).withColumn("block", first_block)
    none = F.lit(NONE).cast("long")
    home = run(start.select(*keys, "vec_id", "v", none.alias("floor")), spark.createDataFrame(own, pair_schema))
    first = stage(spark, ranked(home), "home")

    bound = first.filter(F.col("rank") == how.k).select(F.col("query_id").alias("vec_id"), F.col("score").alias("floor"))
    bounded = in_blocks(asked, sought, 7).join(bound, "vec_id", "left").withColumn("floor", F.coalesce("floor", none))
    worst = {(r["home"], r["dim"]): r["floor"] for r in bounded.groupBy("home", "dim").agg(F.min("floor").alias("floor")).collect()}
    allowed: dict[tuple[int, int], list[tuple[int, int, float]]] = {}
    for (h, d), (_, radius) in sought.items():
        numbers, cs = pivots.value.get(d, (np.zeros(0, np.int32), np.zeros((0, d))))
        where = {int(k): c for k, c in zip(numbers, cs)}
        cell = [c for c, e in held if e == d]
        if h in where and all(c in where for c in cell):
            top = highest(where[h], radius, np.array([where[c] for c in cell]).reshape(-1, d), np.array([held[c, d][1] for c in cell]))
            cell = [c for c, t in zip(cell, top) if t >= worst[h, d]]
        allowed[h, d] = [(c, *held[c, d]) for c in cell]
    table = spark.sparkContext.broadcast(allowed)  # at most pivots x pivots entries for each vector length

    def route(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        centres = {(int(k), d): c for d, (numbers, cs) in pivots.value.items() for k, c in zip(numbers, cs)}
        for pdf in batches:
            for (h, d), rows in pdf.groupby(["home", "dim"]):
                x = _matrix(rows["v"]).astype(float)
                for cell, blocks, far in table.value[h, d]:
                    c = centres.get((cell, d))
                    top = highest(c, far, x, np.zeros(len(x))) if c is not None else np.full(len(x), np.inf)
                    wanted = rows[top >= rows["floor"].to_numpy()]
                    for block in range(blocks):
                        sent = wanted[wanted["first_block"] != block] if cell == h else wanted
                        if len(sent):
                            yield sent.assign(cell=np.int32(cell), block=np.int32(block))[[*keys, "vec_id", "v", "floor"]]

    ready = bounded.drop("blocks").join(F.broadcast(cell_blocks), ["home", "dim"], "left").select("vec_id", "v", "home", "dim", "part", "floor", F.coalesce(first_block, F.lit(-1)).alias("first_block"))
    routed = ready.mapInPandas(route, ", ".join(f"{k} int" for k in keys) + ", vec_id long, v array<long>, floor long")
    rest = run(routed, spark.createDataFrame([(h, d, c, sought[h, d][0]) for (h, d), cs in allowed.items() for c, *_ in cs], pair_schema))
    out = stage(spark, ranked(first.select("query_id", "vec_id", "score").union(rest)).select("query_id", F.col("rank").cast("int").alias("rank"), "vec_id", "score"), "top")
    drop(spark, placed, asked, first)
    return out
