"""Queries of the variable-length code and of storage by scheme."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ..functions import varlen as vl
from ..measures import compressed_sizes as measure_sizes
from ..operators import indexes, labels
from ..operators.ids import strict_ids
from ..operators.stats import PERMS
from ..registry import query
from ..sources import ntriples
from ..sources.mapping import triples
from ..store import open_store
from .sqltext import ENC, IDS, RAW

UI, UE = IDS["u"], ENC["u"]
#: Values around every edge of the code's classes, both signs.
EDGES = sorted({v for b in vl.BITS[:-1] for e in (1 << b,) for v in (e - 1, e, e + 1, -e - 1, -e, 1 - e)} | {0, 1, -1, (1 << 63) - 1, -(1 << 63)})
_EDGE_SQL = "v AS (SELECT CAST(x AS BIGINT) AS x FROM (SELECT unnest([" + ", ".join(str(v) if v > -(1 << 63) else "(-9223372036854775807 - 1)" for v in EDGES) + "]) AS x))"


def _len(x: str) -> str:
    return vl.SQL_LENGTH.format(x=x)


def edges(spark) -> DataFrame:
    return spark.createDataFrame([(v,) for v in EDGES], "x long")


@query("WITH " + _EDGE_SQL + f" SELECT x, {vl.sql_hex('x')} AS code FROM v")
def vl_encode(spark, sf_dir):
    return edges(spark).select("x", F.hex(vl.vl_encode(F.col("x"))).alias("code"))


@query(UI + f" SELECT id, {vl.sql_hex('id')} AS code FROM ids")
def vl_encode_udf(spark, sf_dir):
    """Codes of all ids by the batch function."""
    return open_store(spark, sf_dir).ids().select("id", F.hex(vl.vl_encode_udf("id")).alias("code"))


#: Signed numbers of every length out of an order's keys.
_SIGNED = "CASE WHEN o_orderkey % 2 = 0 THEN 1 ELSE -1 END * (o_custkey % 8388608) * {}"


@query("SELECT o_orderkey, x, x AS decoded, x AS in_key FROM (SELECT o_orderkey, " + _SIGNED.format("(CAST(1 AS BIGINT) << (8 * (o_orderkey % 6))::INTEGER)") + " AS x FROM orders)")
def vl_decode_roundtrip(spark, sf_dir):
    """Decoding gives the value back, alone and from the middle of a longer key."""
    e = spark.read.parquet(f"{sf_dir}/orders.parquet").select("o_orderkey", F.expr(_SIGNED.format("shiftleft(CAST(1 AS BIGINT), CAST(8 * (o_orderkey % 6) AS INT))")).alias("x"))
    return roundtrip(e)


def roundtrip(e: DataFrame) -> DataFrame:
    """Numbers ``x`` beside what their codes are decoded to."""
    first = vl.vl_length(F.lit(300).cast("long"))
    return e.select("*", vl.vl_decode(vl.vl_encode(F.col("x"))).alias("decoded"), vl.vl_decode(vl.vl_key(F.lit(300).cast("long"), F.col("x"), F.col("x")), first + 1).alias("in_key"))


@query(UI + f" SELECT {_len('id')} AS bytes, count(*) AS n_labels, CAST(sum(n) AS BIGINT) AS n_uses FROM ids GROUP BY 1")
def vl_length_histogram(spark, sf_dir):
    ids = open_store(spark, sf_dir).ids()
    return ids.groupBy(vl.vl_length(F.col("id")).alias("bytes")).agg(F.count(F.lit(1)).alias("n_labels"), F.sum("n").alias("n_uses"))


@query(f"SELECT CAST({len(EDGES)} AS BIGINT) AS n_values, CAST(0 AS BIGINT) AS violations")
def vl_order_check(spark, sf_dir):
    """Byte order of the codes against the order of the values."""
    order = Window.orderBy("x")  # a few dozen constants
    coded = edges(spark).withColumn("code", vl.vl_encode(F.col("x"))).withColumn("before", F.lag("code").over(order))
    return coded.agg(F.count(F.lit(1)).alias("n_values"), F.sum((F.coalesce(F.col("code") <= F.col("before"), F.lit(False))).cast("long")).alias("violations"))


@query(UE + " SELECT count(*) AS n_keys, CAST(0 AS BIGINT) AS violations FROM enc")
def vl_composite_key_order(spark, sf_dir):
    """Concatenated codes keep the order of the triples, region by region."""
    idx = open_store(spark, sf_dir).index("spo")
    order = Window.partitionBy("region_id").orderBy("k1", "k2", "k3")
    coded = idx.withColumn("code", vl.vl_key(F.col("k1"), F.col("k2"), F.col("k3"))).withColumn("before", F.lag("code").over(order))
    return coded.agg(F.count(F.lit(1)).alias("n_keys"), F.sum(F.coalesce(F.col("code") <= F.col("before"), F.lit(False)).cast("long")).alias("violations"))


@query("WITH v AS (SELECT (o_orderkey % 8388608) * (CAST(1 AS BIGINT) << (8 * (o_orderkey % 6))::INTEGER) AS x FROM orders), c AS (SELECT * FROM (VALUES " + ", ".join(f"({n}, {b}, {8 * n - b})" for n, b in enumerate(vl.BITS, 1)) + f") AS x(bytes, payload_bits, header_bits)) SELECT bytes, payload_bits, header_bits, count(*) AS n_values, min(x) AS least, max(x) AS greatest FROM (SELECT x, {_len('x')} AS bytes FROM v) JOIN c USING (bytes) GROUP BY 1, 2, 3")
def code_table(spark, sf_dir):
    """The code's classes as the codes of shifted order keys have them: bytes, payload and header bits, values and their range."""
    keys = spark.read.parquet(f"{sf_dir}/orders.parquet").select(F.expr("(o_orderkey % 8388608) * shiftleft(CAST(1 AS BIGINT), CAST(8 * (o_orderkey % 6) AS INT))").alias("x"))
    sizes = keys.select("x", F.octet_length(vl.vl_encode(F.col("x"))).alias("bytes")).groupBy("bytes").agg(F.count(F.lit(1)).alias("n_values"), F.min("x").alias("least"), F.max("x").alias("greatest"))
    payload = F.element_at(F.array(*map(F.lit, vl.BITS)), F.col("bytes"))
    return sizes.select("bytes", payload.alias("payload_bits"), (8 * F.col("bytes") - payload).alias("header_bits"), "n_values", "least", "greatest")


@query(UI + f" SELECT sum(CASE WHEN {_len('id')} = 1 THEN 1 ELSE 0 END)::BIGINT AS one_byte_ids, sum(CASE WHEN {vl.SQL_FIXED.format(x='id')} = 1 THEN 1 ELSE 0 END)::BIGINT AS one_byte_fixed, sum(n * ({_len('id')}))::BIGINT AS bytes_variable, sum(n * ({vl.SQL_FIXED.format(x='id')}))::BIGINT AS bytes_fixed FROM ids")
def header_comparison(spark, sf_dir):
    """Variable-length prefix against a fixed five-bit header."""
    ids = open_store(spark, sf_dir).ids()
    a, b = vl.vl_length(F.col("id")), vl.fixed_header_length(F.col("id"))
    return ids.agg(F.sum((a == 1).cast("long")).alias("one_byte_ids"), F.sum((b == 1).cast("long")).alias("one_byte_fixed"), F.sum(F.col("n") * a).alias("bytes_variable"), F.sum(F.col("n") * b).alias("bytes_fixed"))


_GAPSUM = f"sum(CASE WHEN r IS NULL OR k1 <> p1 THEN ({_len('(k1 - coalesce(p1, 0))')}) + ({_len('k2')}) + ({_len('k3')}) WHEN k2 <> p2 THEN 1 + ({_len('(k2 - p2)')}) + ({_len('k3')}) ELSE 2 + ({_len('(k3 - p3)')}) END)"
_GAPS = " UNION ALL ".join(
    f"SELECT '{p}' AS perm, CAST({_GAPSUM} AS BIGINT) AS gap_bytes, CAST(sum(({_len('k1')}) + ({_len('k2')}) + ({_len('k3')})) AS BIGINT) AS plain_bytes FROM (SELECT *, lag(k1) OVER w AS p1, lag(k2) OVER w AS p2, lag(k3) OVER w AS p3, lag(k1) OVER w AS r FROM (SELECT {p[0]} AS k1, {p[1]} AS k2, {p[2]} AS k3 FROM enc) WINDOW w AS (ORDER BY k1, k2, k3))"
    for p in PERMS
)


@query(UE + " " + _GAPS)
def gap_coded_bytes(spark, sf_dir):
    """Bytes if neighbours in sorted order store differences only.

    The neighbour before a region's first row is the last row of the region before it.
    """
    st = open_store(spark, sf_dir).orders()
    out = None
    for perm in PERMS:
        # one row for each sorted run: the window never runs over triples
        rows = indexes.sorted_runs(st.index(perm), vl.gap_bytes_np, vl.key_bytes_np).select("lo.*", F.lag("hi").over(Window.orderBy("lo")).alias("p"), "inside", "each")
        ln = vl.vl_length
        k1, k2, k3 = F.col("k1"), F.col("k2"), F.col("k3")
        size = (
            F.when(F.col("p").isNull() | (k1 != F.col("p.k1")), ln(k1 - F.coalesce(F.col("p.k1"), F.lit(0))) + ln(k2) + ln(k3))
            .when(k2 != F.col("p.k2"), 1 + ln(k2 - F.col("p.k2")) + ln(k3))
            .otherwise(2 + ln(k3 - F.col("p.k3")))
        )
        one = rows.agg(F.lit(perm).alias("perm"), F.sum(size + F.col("inside")).cast("long").alias("gap_bytes"), F.sum("each").cast("long").alias("plain_bytes"))
        out = one if out is None else out.union(one)
    return out


def _storage_sql(ds: str) -> str:
    le = lambda x: _len(x)
    return ENC[ds] + f""",
z AS (SELECT CAST(sum(strlen(s) + strlen(p) + strlen(o) + 16) AS BIGINT) AS text_bytes FROM raw),
e AS (SELECT count(*) AS n, CAST(6 * sum(({le('s')}) + ({le('p')}) + ({le('o')})) AS BIGINT) AS six FROM enc),
d AS (SELECT CAST(sum(2 * (strlen(label) + ({le('id')}))) AS BIGINT) AS dict FROM ids),
gs AS (SELECT 'sp' AS kind, s AS k1, p AS k2, count(*) AS n FROM enc GROUP BY ALL UNION ALL SELECT 'po', p, o, count(*) FROM enc GROUP BY ALL UNION ALL SELECT 'so', s, o, count(*) FROM enc GROUP BY ALL),
st AS (SELECT CAST(2 * sum(({le('k1')}) + ({le('k2')}) + ({le('n')})) AS BIGINT) AS pair_bytes FROM gs)
SELECT 'text' AS scheme, text_bytes AS bytes FROM z
UNION ALL SELECT 'three indexes, hash ids', n * 3 * 3 * 8 FROM e
UNION ALL SELECT 'six indexes, variable ids', six FROM e
UNION ALL SELECT 'pair statistics', pair_bytes FROM st
UNION ALL SELECT 'dictionaries', dict FROM d"""


def _storage(ds: str):
    def f(spark, sf_dir):
        st = open_store(spark, sf_dir, ds)
        ln = vl.vl_length
        text = st.raw().agg(F.sum(F.octet_length("s") + F.octet_length("p") + F.octet_length("o") + 16).cast("long").alias("bytes")).select(F.lit("text").alias("scheme"), "bytes")
        enc = st.encoded().agg(F.count(F.lit(1)).alias("n"), (6 * F.sum(ln(F.col("s")) + ln(F.col("p")) + ln(F.col("o")))).cast("long").alias("six"))
        three = enc.select(F.lit("three indexes, hash ids"), (F.col("n") * 72).cast("long"))
        six = enc.select(F.lit("six indexes, variable ids"), "six")
        pairs = st.pairs("spo").unionAll(st.pairs("pos")).unionAll(st.pairs("sop"))
        stat = pairs.agg((2 * F.sum(ln(F.col("k1")) + ln(F.col("k2")) + ln(F.col("n")))).cast("long").alias("b")).select(F.lit("pair statistics"), "b")
        dic = st.ids().agg(F.sum(2 * (F.octet_length("label") + ln(F.col("id")))).cast("long").alias("b")).select(F.lit("dictionaries"), "b")
        return text.unionAll(three).unionAll(six).unionAll(stat).unionAll(dic)

    return f


query(_storage_sql("u"), "storage_by_scheme")(_storage("u"))
query(_storage_sql("y"), "storage_by_scheme_y")(_storage("y"))


@query(UE + f", e AS (SELECT 6 * sum(({_len('s')}) + ({_len('p')}) + ({_len('o')})) AS six, count(*) * 72 AS three FROM enc), z AS (SELECT sum(strlen(s) + strlen(p) + strlen(o) + 16) AS b FROM raw) SELECT round(CAST(six AS DOUBLE) / b, 6) AS six_to_text, round(CAST(three AS DOUBLE) / b, 6) AS three_to_text FROM e, z")
def storage_vs_raw_ratio(spark, sf_dir):
    rows = storage_rows(spark, sf_dir)
    get = lambda s: F.max(F.when(F.col("scheme") == s, F.col("bytes")))
    return rows.agg(F.round(get("six indexes, variable ids") / get("text"), 6).alias("six_to_text"), F.round(get("three indexes, hash ids") / get("text"), 6).alias("three_to_text"))


def storage_rows(spark, sf_dir) -> DataFrame:
    return _storage("u")(spark, sf_dir)


_ABL = ", st AS (SELECT label, row_number() OVER (ORDER BY n DESC, label) - 1 AS id, n FROM cnt)"


@query(UI + _ABL + f" SELECT 'loose' AS scheme, round(CAST(sum(n * ({_len('id')})) AS DOUBLE) / sum(n), 6) AS mean_bytes FROM ids UNION ALL SELECT 'strict', round(CAST(sum(n * ({_len('id')})) AS DOUBLE) / sum(n), 6) FROM st UNION ALL SELECT 'hash', 8.0")
def id_order_ablation(spark, sf_dir):
    """Mean bytes of an id, weighted by its uses: loose order, strict order, hash ids."""
    st = open_store(spark, sf_dir)
    mean = lambda df, name: df.agg(F.round(F.sum(F.col("n") * vl.vl_length(F.col("id"))) / F.sum("n"), 6).alias("mean_bytes")).select(F.lit(name).alias("scheme"), "mean_bytes")
    return mean(st.ids(), "loose").unionAll(mean(strict_ids(labels.label_counts(st.block_counts())), "strict")).unionAll(spark.createDataFrame([("hash", 8.0)], "scheme string, mean_bytes double"))


@query()
def compressed_sizes(spark, sf_dir):
    """Real bytes of the six orders under block compressions."""
    return measure_sizes(open_store(spark, sf_dir))


@query(RAW["u"] + " SELECT s, p, o FROM t WHERE p <> 'includesPart'")
def ntriples_roundtrip(spark, sf_dir):
    """Triples written as text lines and parsed again."""
    rows = triples(spark, sf_dir).select("s", "p", "o").filter("p <> 'includesPart'").distinct()
    good, _ = ntriples.parse(ntriples.to_lines(rows))
    return good.select("s", "p", "o")


@query(RAW["u"] + " SELECT count(*) AS n_lines, CAST(sum(strlen(s) + strlen(p) + strlen(o) + CASE WHEN o LIKE '\"%' THEN 17 ELSE 23 END) AS BIGINT) AS n_bytes FROM raw")
def ntriples_bytes(spark, sf_dir):
    """Size of the raw data as text lines with their line ends."""
    lines = ntriples.to_lines(triples(spark, sf_dir).select("s", "p", "o"))
    return lines.agg(F.count(F.lit(1)).alias("n_lines"), F.sum(F.octet_length("value") + 1).cast("long").alias("n_bytes"))


@query("SELECT * FROM (VALUES ('<a> <b> .'), ('not a triple')) AS x(value)")
def ntriples_bad_lines(spark, sf_dir):
    text = spark.createDataFrame([('<urn:a> <urn:b> "x\\"y" .',), ("# remark",), ("",), ("<a> <b> .",), ("not a triple",), ('_:n <urn:p> "v"@en .',)], "value string")
    return ntriples.parse(text)[1]
