"""Exact top-k search and conversation collapse."""

import numpy as np
from pyspark.sql import functions as F

from sixway.llm import conversation_collapse as chat
from sixway.llm import cover_tree


def brute(vectors, queries, k):
    ids = sorted(vectors)
    out = []
    for q in sorted(queries):
        scored = sorted(((-int(np.dot(vectors[q], vectors[i])), i) for i in ids if i != q and len(vectors[i]) == len(vectors[q])))[:k]
        out += [(q, n, i, -s) for n, (s, i) in enumerate(scored, 1)]
    return out


def search(spark, rows, how, every=3):
    df = cover_tree.integer_vectors(spark.createDataFrame(rows, "vec_id long, embedding array<float>, score double"), "vec_id", "embedding", 64)
    return sorted(map(tuple, cover_tree.top_k(df, df.filter(F.col("vec_id") % every == 0), how).collect())), df


def test_top_k_with_copies_ties_and_bad_vectors(spark):
    rng = np.random.default_rng(1)
    rows = [(i, [float(x) for x in rng.normal(size=8)], 0.0) for i in range(120)]
    rows += [(i, rows[0][1], 0.0) for i in range(200, 260)]  # one vector many times
    rows += [(300, None, 0.0), (301, [], 0.0), (303, [float("nan")] * 8, 0.0), (306, [1.0, None] * 4, 0.0), (309, [0.5, 0.5], 0.0), (312, [float("inf")] * 8, 0.0)]
    got, df = search(spark, rows, cover_tree.TopK(k=5, block=30, pivots=4, leaf=4))
    vectors = {r["vec_id"]: np.array(r["v"]) for r in df.collect()}
    assert not {300, 301, 303, 306, 312} & set(vectors) and 309 in vectors
    assert got == brute(vectors, [i for i in vectors if i % 3 == 0], 5)


def test_top_k_with_repeated_rows(spark):
    rng = np.random.default_rng(3)
    rows = [(i, [float(x) for x in rng.normal(size=8)], 0.0) for i in range(90)]
    how = cover_tree.TopK(k=5, block=30, pivots=4, leaf=4)
    once, df = search(spark, rows, how)
    assert once == brute({r["vec_id"]: np.array(r["v"]) for r in df.collect()}, range(0, 90, 3), 5)
    assert search(spark, rows * 2, how)[0] == once
    # one row many times beside other ids of the same vector
    many = rows + [rows[0]] * 30 + [(i, rows[0][1], 0.0) for i in range(200, 204)]
    got, df = search(spark, many, how)
    assert got == brute({r["vec_id"]: np.array(r["v"]) for r in df.collect()}, [*range(0, 90, 3), 201], 5)


def test_best_counts_an_entry_once():
    best = cover_tree.Best(1, 2, np.array([cover_tree.NONE]))
    best.add(np.array([0]), np.array([[3, 3, 2, 1]]), np.array([7, 7, 8, 9]))
    assert best.score.tolist() == [[3, 2]] and best.id.tolist() == [[7, 8]]


def test_top_k_empty_and_single(spark):
    assert search(spark, [], cover_tree.TopK(k=3))[0] == []
    assert search(spark, [(0, [1.0, 2.0], 0.0)], cover_tree.TopK(k=3))[0] == []


def test_dual_search_prunes():
    rng = np.random.default_rng(2)
    centres = rng.normal(size=(20, 6)) * 50
    pts = (centres[rng.integers(0, 20, 4000)] + rng.normal(size=(4000, 6))).round().astype(np.int64)
    ids = np.arange(4000)
    q = pts[::10]
    scores = q @ pts.T
    scores[np.arange(len(q)), ids[::10]] = cover_tree.NONE
    want = -np.sort(-scores, axis=1)[:, :10]
    tree, others = cover_tree.CoverTree(q, 8), cover_tree.CoverTree(pts, 16)
    assert any(tree.children) and sorted(tree.below[0].tolist()) == list(range(len(q)))
    best = cover_tree.Best(len(q), 10, np.full(len(q), cover_tree.NONE))
    work = cover_tree.dual_search(tree, ids[::10], others, ids, best)
    assert np.array_equal(best.score, want) and work.products < 0.5 * scores.size
    # with bounds from an earlier search whole subtrees of queries prune at once
    again = cover_tree.Best(len(q), 10, want[:, -1].copy())
    less = cover_tree.dual_search(tree, ids[::10], others, ids, again)
    assert np.array_equal(again.score[again.score >= want[:, -1:]], want.ravel()) and less.pruned > work.pruned and less.products <= work.products


def test_products_are_exact():
    q = np.array([[2**30 + 1, 3]], np.int64)
    assert cover_tree._products(q, q)[0, 0] == (2**30 + 1) ** 2 + 9


def test_top_k_of_several_lengths_and_cells(spark):
    rng = np.random.default_rng(7)
    rows = [(i, [float(x) for x in rng.normal(size=4 if i % 5 else 3) + 9 * (i % 7)], 0.0) for i in range(400)] + [(900, [1.0] * 11, 0.0)]
    how = cover_tree.TopK(k=7, block=20, most=40, pivots=9, leaf=4)
    got, df = search(spark, rows, how, every=4)
    assert got == brute({r["vec_id"]: np.array(r["v"]) for r in df.collect()}, [*range(0, 400, 4), 900], 7)


SCHEMA = "conv_id long, turn long, role string, text string, n_turns int"


def test_collapse(spark):
    def conv(c, *texts):
        return [(c, i, "user" if i % 2 == 0 else "assistant", t, 0) for i, t in enumerate(texts)]

    rows = conv(1, "a", "b") + conv(2, "a", "b", "c") + conv(3, "a", "b", "c") + conv(4, "a", "x") + conv(5, "b") + conv(6, "a") + conv(7, None, "y") + conv(8, "", "y", "z")
    rows += [(None, 0, "user", "lost", 0), (2, 1, "assistant", "b", 0)]  # no id; a repeated turn
    got = {r["conv_id"]: r for r in chat.collapse(spark.createDataFrame(rows, SCHEMA)).collect()}
    assert set(got) == {2, 4, 5, 8}
    assert got[2]["n_equal"] == 2 and got[2]["n_turns"] == 3
    assert got[2]["rendered"] == "<|user|>\na\n<|assistant|>\nb\n<|user|>\nc\n"


def test_collapse_of_a_very_long_conversation(spark):
    rows = [(1, i, "user", f"t{i}", 0) for i in range(5000)] + [(2, i, "user", f"t{i}", 0) for i in range(3000)]
    got = chat.collapse(spark.createDataFrame(rows, SCHEMA)).collect()
    assert [(r["conv_id"], r["n_turns"]) for r in got] == [(1, 5000)]


def test_collapse_empty(spark):
    assert chat.collapse(spark.createDataFrame([], SCHEMA)).isEmpty()
