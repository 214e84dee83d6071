"""Queries of streams against their batch twins, and of the rivals' imports."""

from __future__ import annotations

from pyspark.sql import functions as F

from ..operators import baselines
from ..plans.algebra import Pattern
from ..registry import query
from ..store import open_store
from ..streaming import events as ev
from .answers import BGPS, bgp_sql
from .sqltext import RAW


def _stream(spark, sf_dir):
    return ev.source(spark, ev.split_by_day(spark, sf_dir), per_trigger=1000)


@query("SELECT date_trunc('day', ts) AS start, event_type, count(*) AS n FROM events GROUP BY ALL")
def stream_tumbling_counts(spark, sf_dir):
    out = ev.drain(ev.tumbling_counts(_stream(spark, sf_dir)), spark, mode="complete")
    return out.select(F.col("start").cast("timestamp_ntz").alias("start"), "event_type", "n")


@query("SELECT time_bucket(INTERVAL 6 HOUR, ts, TIMESTAMP '1970-01-01') - k * INTERVAL 6 HOUR AS start, event_type, count(*) AS n FROM events, (SELECT unnest([0, 1, 2, 3]) AS k) GROUP BY ALL")
def stream_sliding_counts(spark, sf_dir):
    out = ev.drain(ev.tumbling_counts(_stream(spark, sf_dir), "1 day", "6 hours"), spark, mode="complete")
    return out.select(F.col("start").cast("timestamp_ntz").alias("start"), "event_type", "n")


@query("WITH m AS (SELECT *, CASE WHEN ts - lag(ts) OVER w < INTERVAL 12 HOUR THEN 0 ELSE 1 END AS opened FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)), q AS (SELECT *, sum(opened) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS sess FROM m) SELECT min(ts) AS start, user_id, count(*) AS n FROM q GROUP BY user_id, sess")
def stream_session_counts(spark, sf_dir):
    out = ev.drain(ev.session_counts(_stream(spark, sf_dir)), spark, mode="complete")
    return out.select(F.col("start").cast("timestamp_ntz").alias("start"), "user_id", "n")


_TR = "WITH x AS (SELECT concat('event:', event_id) AS s, 'byUser' AS p, concat('user:', user_id) AS o FROM events UNION ALL SELECT concat('event:', event_id), 'eventType', concat('\"', event_type, '\"') FROM events)"


@query(_TR + " SELECT DISTINCT s, p, o FROM x")
def stream_dedup(spark, sf_dir):
    """Every triple arrives twice and leaves once."""
    s = ev.triples_of(_stream(spark, sf_dir))
    return ev.drain(ev.without_repeats(s.withColumn("k", F.explode(F.array(F.lit(1), F.lit(2)))).drop("k")), spark).select("s", "p", "o")


@query(_TR + " SELECT p, o, count(*) AS n FROM x GROUP BY p, o")
def stream_delta_stats(spark, sf_dir):
    return ev.delta_pairs(ev.triples_of(_stream(spark, sf_dir)), spark)


@query(RAW["s"] + " , k AS (SELECT s AS l FROM raw UNION SELECT p FROM raw UNION SELECT o FROM raw) SELECT count(*) AS n_labels, CAST(0 AS BIGINT) AS clashes, CAST(0 AS BIGINT) AS holes FROM k")
def stream_label_append(spark, sf_dir):
    """The dictionary stays dense while labels arrive that it didn't know."""
    st = open_store(spark, sf_dir, "s")
    known = st.ids().filter(F.col("id") < 100)
    facts = spark.readStream.schema("s string, p string, o string").parquet(_written(spark, st))
    d = ev.append_labels(facts, known, spark)
    return d.agg(F.count(F.lit(1)).alias("n_labels"), (F.count(F.lit(1)) - F.count_distinct("id")).alias("clashes"), (F.max("id") + 1 - F.count_distinct("id")).alias("holes"))


def _written(spark, st) -> str:
    from ..staging import fresh

    path = fresh(spark, "facts")
    st.raw().select("s", "p", "o").write.parquet(path)
    return path


@query("SELECT e.event_id, n.name AS kind FROM events e JOIN (VALUES ('click', 'visit'), ('view', 'visit'), ('purchase', 'sale')) AS n(event_type, name) USING (event_type)")
def stream_static_join(spark, sf_dir):
    names = spark.createDataFrame([("click", "visit"), ("view", "visit"), ("purchase", "sale")], "event_type string, kind string")
    return ev.drain(_stream(spark, sf_dir).join(F.broadcast(names), "event_type").select("event_id", "kind"), spark)


@query("SELECT a.event_id AS error_id, b.event_id AS purchase_id FROM events a JOIN events b ON a.user_id = b.user_id AND a.event_type = 'error' AND b.event_type = 'purchase' AND b.ts >= a.ts AND b.ts < a.ts + INTERVAL 1 HOUR")
def stream_stream_join(spark, sf_dir):
    return ev.drain(ev.stream_join(_stream(spark, sf_dir)), spark)


@query(RAW["u"] + " SELECT perm, count(*) AS n FROM t, (SELECT unnest(['spo', 'pos', 'osp']) AS perm) GROUP BY perm")
def baseline_three(spark, sf_dir):
    """Rows of the predecessor's three orders."""
    st = _three(spark, sf_dir)
    out = None
    for perm, rows in st.orders.items():
        one = rows.agg(F.count(F.lit(1)).alias("n")).select(F.lit(perm).alias("perm"), "n")
        out = one if out is None else out.union(one)
    return out


_KEPT: dict[tuple, baselines.ThreeStore] = {}


def _three(spark, sf_dir) -> baselines.ThreeStore:
    key = (spark.sparkContext.applicationId, sf_dir)
    if key not in _KEPT:
        _KEPT[key] = baselines.import_three(spark, sf_dir)
    return _KEPT[key]


def _three_join(name: str, texts: list[str]):
    @query(bgp_sql(texts), name)
    def f(spark, sf_dir):
        """The predecessor's hash joins over its own three orders."""
        return _three(spark, sf_dir).join([Pattern.of(t) for t in texts])


for _n in ("bgp_q1", "bgp_q2", "bgp_q3", "bgp_q10"):
    _three_join("three_" + _n, BGPS[_n])


@query(RAW["u"] + " SELECT perm, count(*) AS n FROM t, (SELECT unnest(['ops', 'osp', 'pos', 'pso', 'sop', 'spo']) AS perm) GROUP BY perm")
def baseline_central(spark, sf_dir):
    """Rows of the single-machine store's six orders."""
    return baselines.indexed_rows(spark, baselines.import_central(spark, sf_dir))


@query(RAW["u"] + ", f AS (SELECT p, count(*) AS n_rows FROM t GROUP BY p), r AS (SELECT p, count(*) AS n_raw FROM raw GROUP BY p), g AS (SELECT p, s, count(*) AS n FROM raw GROUP BY p, s), d AS (SELECT p, count(*) AS subjects, max(n) AS most FROM g GROUP BY p) SELECT p, n_raw, n_rows, subjects, most FROM f JOIN r USING (p) JOIN d USING (p)")
def baseline_flat(spark, sf_dir):
    """Products of the flat store's jobs for each predicate: occurrences, rows of its file, subjects, largest subject."""
    st = baselines.import_flat(spark, sf_dir)
    rows = spark.read.schema("s string, o string, p string").parquet(st.files).groupBy("p").agg(F.count(F.lit(1)).alias("n_rows"))
    return rows.join(st.counts.withColumnRenamed("n", "n_raw"), "p").join(st.degrees, "p")


@query(RAW["u"] + " SELECT o AS class, count(*) AS n FROM t WHERE p = 'type' GROUP BY o")
def baseline_flat_classes(spark, sf_dir):
    """Rows of the flat store's files by class."""
    st = baselines.import_flat(spark, sf_dir)
    return spark.read.schema("s string, o string").parquet(st.classes).groupBy(F.col("o").alias("class")).agg(F.count(F.lit(1)).alias("n"))


@query("SELECT date_trunc('day', ts) AS start, count(*) AS n FROM events WHERE ts < (SELECT date_trunc('day', max(ts)) FROM events) GROUP BY 1")
def stream_late_data(spark, sf_dir):
    """Daily counts in append mode where every event is sent a second time after the watermark has passed: the late ones are dropped.

    The last day stays open, as nothing closes it.
    """
    events = spark.read.parquet(f"{sf_dir}/events.parquet")
    return ev.counts_with_late(spark, events)
