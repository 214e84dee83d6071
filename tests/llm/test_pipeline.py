"""The pipeline's stages on the small table, against plain versions of what they promise."""

import pytest

corpus_pipeline = pytest.importorskip("corpus_pipeline")


def test_stages(spark, sf):
    from sixway.llm.shared import stage

    from .test_text_operators import brute_components

    docs = spark.read.parquet(f"{sf}/documents.parquet")
    columns = docs.columns
    text = {r["doc_id"]: r["text"] for r in docs.select("doc_id", "text").collect()}
    kept = {}
    for name, step in corpus_pipeline.STAGES[:-1]:
        docs = stage(spark, step(spark, docs, sf), name)
        assert docs.columns == columns
        kept[name] = {r["doc_id"]: r["text"] for r in docs.select("doc_id", "text").collect()}
    assert set(kept["language"]) == {i for i, t in text.items() if t and any(c.isalpha() for c in t)}
    groups = brute_components(kept["language"])
    assert set(kept["near_duplicates"]) == {i for i, (_, c) in groups.items() if i == c}
    assert set(kept["secrets"]) == set(kept["near_duplicates"])
    toxic = {r["doc_id"] for r in spark.read.parquet(f"{sf}/labels.parquet").filter("toxic = 1").collect()}
    clean = {r["doc_id"] for r in spark.read.parquet(f"{sf}/labels.parquet").filter("toxic = 0").collect()}
    assert not toxic & set(kept["mixing"])
    assert len(clean & set(kept["secrets"]) - set(kept["mixing"])) <= 1
    last = corpus_pipeline.STAGES[-1][1](spark, docs, sf).collect()
    assert {r["doc_id"] for r in last} == set(kept["mixing"]) and all(r["n_ids"] > 0 for r in last)


def test_mixing_keeps_clean_documents(spark, tmp_path):
    import numpy as np

    rng = np.random.default_rng(4)
    rows, labels = [], []
    for i in range(4000):
        words = [f"w{k}" for k in rng.integers(0, 40, 30)]
        toxic = i % 40 == 0
        shy = i % 400 == 0  # a toxic document that uses only a word which many clean ones share
        words += ["doubtful"] if i % 16 == 0 and not toxic or shy else ["foul", "vile"] if toxic else []
        rows.append((i, " ".join(words)))
        labels.append((i, 1 - int(toxic), int(toxic)))
    spark.createDataFrame(labels, "doc_id long, quality int, toxic int").write.parquet(f"{tmp_path}/labels.parquet")
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    got = {r["doc_id"] for r in corpus_pipeline.mixing(spark, docs, str(tmp_path)).collect()}
    clean = {i for i, _, t in labels if not t}
    assert clean <= got
    assert not {i for i, t in rows if "foul" in t} & got


def test_language_rejects_gibberish(spark, sf):
    import numpy as np

    rng = np.random.default_rng(3)
    alphabets = ["abcdefghijklmnopqrstuvwxyz ", "ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789+/", "0123456789abcdef"]
    noise = ["".join(rng.choice(list(a), n)) for a in alphabets for n in (200, 2000) for _ in range(5)]
    noise += ["это русский текст о погоде и природе " * 5, "東京は日本の首都です。" * 10]
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    clean = {r["doc_id"] for r in docs.filter("text rlike '[a-z]'").select("doc_id").collect()}
    other = spark.createDataFrame([(-1 - i, t) for i, t in enumerate(noise)], "doc_id long, text string")
    got = {r["doc_id"] for r in corpus_pipeline.language(spark, docs.unionByName(other, allowMissingColumns=True), sf).select("doc_id").collect()}
    assert clean <= got and min(got) >= 0


def test_rows_without_own_id_stand_alone(spark, sf):
    text = "one two three four five six seven eight nine ten "
    rows = [(1, text * 2), (2, text * 2), (3, text * 2), (3, "quite another text of the same id"), (4, "copied row"), (4, "copied row"), (None, "no id here"), (None, text * 2)]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    got = [tuple(r) for r in corpus_pipeline.near_duplicates(spark, docs, sf).collect()]
    assert sorted(got, key=str) == sorted([rows[0], rows[2], rows[3], rows[4], rows[6], rows[7]], key=str)
