"""Queries of the bulk load: counts, ids, dictionaries, translation, orders, statistics, samples, balance."""

from __future__ import annotations

from concurrent.futures import ThreadPoolExecutor
from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ..operators import ids as ids_
from ..operators import indexes, labels, ranges, stats, translate
from ..registry import query
from ..sources import mapping
from ..store import open_store
from .sqltext import ENC, IDS, RAW, ids_of

U, UI, UE = RAW["u"], IDS["u"], ENC["u"]


def _triples(dataset: str):
    @query(RAW[dataset] + " SELECT s, p, o FROM t", name=f"triples_{dataset}")
    def f(spark, sf_dir):
        return mapping.triples(spark, sf_dir, dataset).select("s", "p", "o").distinct()


for _d in ("u", "y", "s"):
    _triples(_d)


@query(U + " SELECT p, count(*) AS n FROM raw GROUP BY p")
def triples_count_by_predicate(spark, sf_dir):
    return mapping.triples(spark, sf_dir).groupBy("p").agg(F.count(F.lit(1)).alias("n"))


_OCC = " , b AS (SELECT block_id, s AS label FROM raw UNION ALL SELECT block_id, p FROM raw UNION ALL SELECT block_id, o FROM raw)"


@query(U + _OCC + " SELECT block_id, label, count(*) AS n FROM b GROUP BY ALL")
def block_label_counts(spark, sf_dir):
    return labels.block_label_counts(mapping.triples(spark, sf_dir))


@query(U + _OCC + " SELECT DISTINCT block_id, label FROM b")
def block_labels(spark, sf_dir):
    return labels.block_labels(open_store(spark, sf_dir).block_counts())


@query(UI + " SELECT label, n FROM cnt")
def label_counts(spark, sf_dir):
    return labels.label_counts(open_store(spark, sf_dir).block_counts())


@query(UI + " SELECT label, n FROM cnt")
def label_counts_direct(spark, sf_dir):
    return labels.label_counts_direct(mapping.triples(spark, sf_dir))


def _local(spark, sf_dir, reducers=8) -> DataFrame:
    return labels.local_ids(labels.label_counts(open_store(spark, sf_dir).block_counts()), reducers)


@query(UI + " SELECT red, num_keys, least, first FROM offs")
def reducer_key_counts(spark, sf_dir):
    return ids_.reducer_offsets(_local(spark, sf_dir), 8)


@query(UI + " SELECT label, n, red, loc FROM loc")
def local_label_order(spark, sf_dir):
    return _local(spark, sf_dir)


@query(UI + " SELECT label, id, n FROM ids")
def loose_ids(spark, sf_dir):
    return open_store(spark, sf_dir).ids()


@query(U + ids_of(1) + " SELECT label, id, n FROM ids")
def loose_ids_r1(spark, sf_dir):
    return ids_.loose_ids(labels.label_counts(open_store(spark, sf_dir).block_counts()), 1)


@query(UI + " SELECT count(*) AS n_labels, min(id) AS min_id, max(id) AS max_id, count(DISTINCT id) AS n_distinct, max(id) + 1 - count(DISTINCT id) AS holes FROM ids")
def id_density(spark, sf_dir):
    return ids_.id_density(open_store(spark, sf_dir).ids())


@query(UI + " SELECT label, row_number() OVER (ORDER BY n DESC, label) - 1 AS id, n FROM cnt")
def strict_ids(spark, sf_dir):
    return ids_.strict_ids(labels.label_counts(open_store(spark, sf_dir).block_counts()))


@query(UI + " SELECT label, upper(substr(md5(label), 1, 16)) AS id_hex FROM cnt")
def hash_ids(spark, sf_dir):
    return ids_.hash_ids(open_store(spark, sf_dir).ids())


@query(UI + " SELECT count(*) AS n_labels, count(DISTINCT substr(md5(label), 1, 16)) AS n_ids, count(*) - count(DISTINCT substr(md5(label), 1, 16)) AS collisions FROM cnt")
def hash_id_collisions(spark, sf_dir):
    h = ids_.hash_ids(open_store(spark, sf_dir).ids())
    return h.agg(F.count(F.lit(1)).alias("n_labels"), F.count_distinct("id_hex").alias("n_ids")).withColumn("collisions", F.col("n_labels") - F.col("n_ids"))


@query(UI + " SELECT label, id FROM ids")
def dictionary_by_label(spark, sf_dir):
    """The stored dictionary in order of labels, cut by sampled labels."""
    return open_store(spark, sf_dir).by_label().select("label", "id")


@query(UI + " SELECT id, label FROM ids")
def dictionary_by_id(spark, sf_dir):
    """The stored dictionary in order of ids: ranges of equal width, balanced as the ids are dense."""
    return open_store(spark, sf_dir).by_id().select("id", "label")


@query(UI + " SELECT CAST(floor(id / 8192) AS BIGINT) AS part, count(*) AS n FROM ids GROUP BY 1")
def id_space_partitions(spark, sf_dir):
    return open_store(spark, sf_dir).ids().groupBy(F.floor(F.col("id") / 8192).alias("part")).agg(F.count(F.lit(1)).alias("n"))


#: Samples of about 500 keys for each of four regions, by a hash.
_SOME = "CAST('0x' || substr(md5({x}), 1, 8) AS BIGINT) % 1000000 < least(1000000, (2000 * 1000000 + z.m - 1) // z.m)"
_LABELCUT = f""",
few AS (SELECT i.label FROM (SELECT unnest([s, p, o]) AS id FROM enc, (SELECT count(*) AS m FROM raw) z WHERE {_SOME.format(x="concat_ws('|', s, p, o)")}) e JOIN ids i USING (id)),
rk AS (SELECT label, row_number() OVER (ORDER BY label) AS pos, count(*) OVER () AS m FROM few),
cut AS (SELECT DISTINCT label FROM rk, (SELECT unnest([1, 2, 3]) AS i) WHERE pos = i * m // 4 + 1),
spread AS (SELECT c.label, (SELECT count(*) FROM cut WHERE cut.label <= c.label) AS part FROM cnt c)"""


@query(UE + _LABELCUT + " SELECT CAST(part AS INTEGER) AS part, count(*) AS n, min(label) AS lo, max(label) AS hi FROM spread GROUP BY 1")
def label_space_partitions(spark, sf_dir):
    return open_store(spark, sf_dir).by_label().groupBy(F.col("region_id").alias("part")).agg(F.count(F.lit(1)).alias("n"), F.min("label").alias("lo"), F.max("label").alias("hi"))


@query(UI + _OCC + " SELECT label, id, count(*) AS n_blocks, string_agg(CAST(block_id AS VARCHAR), ',' ORDER BY block_id) AS blocks FROM (SELECT DISTINCT block_id, label FROM b) JOIN ids USING (label) GROUP BY label, id")
def label_postings(spark, sf_dir):
    st = open_store(spark, sf_dir)
    return translate.posting_lists(translate.label_postings(st.ids(), labels.block_labels(st.block_counts())))


@query(UI + _OCC + " SELECT DISTINCT block_id, label, id FROM b JOIN ids USING (label)")
def block_translation(spark, sf_dir):
    return open_store(spark, sf_dir).translation()


@query(U + " SELECT s, p, o FROM t WHERE p = 'inRegion' OR p = 'ofNation'")
def decode_roundtrip(spark, sf_dir):
    """Labels to ids and back leave triples as they were."""
    st = open_store(spark, sf_dir)
    some = mapping.triples(spark, sf_dir).select("s", "p", "o").filter("p in ('inRegion', 'ofNation')").distinct()
    return ids_.decode_ids(ids_.encode_terms(some, st.ids(), ["s", "p", "o"]), st.ids(), ["s", "p", "o"])


@query(UI + " SELECT w AS label, id FROM (SELECT unnest(['region:0', 'type', 'nothing:here']) AS w) JOIN ids ON label = w")
def lookup_unknown_label(spark, sf_dir):
    """An unknown label yields no row; one pruned lookup for all."""
    return open_store(spark, sf_dir).lookup_labels(["region:0", "type", "nothing:here"])


@query(UE + " SELECT s, p, o FROM enc")
def encoded_triples(spark, sf_dir):
    return open_store(spark, sf_dir).encoded()


@query(UE + " SELECT s, p, o FROM enc")
def encoded_triples_grouped(spark, sf_dir):
    return translate.encode_triples_grouped(mapping.triples(spark, sf_dir), open_store(spark, sf_dir).translation())


@query(UE + " SELECT s, p, o FROM enc")
def encoded_triples_naive(spark, sf_dir):
    return translate.encode_triples_naive(mapping.triples(spark, sf_dir), open_store(spark, sf_dir).ids())


@query(UE + " SELECT s, p, o FROM enc")
def encoded_triples_headtail(spark, sf_dir):
    return translate.encode_triples_headtail(mapping.triples(spark, sf_dir), open_store(spark, sf_dir).ids(), head=1000)


@query(UE + " " + " UNION ALL ".join(f"SELECT '{p}' AS perm, {p[0]} AS k1, {p[1]} AS k2, {p[2]} AS k3 FROM enc" for p in stats.PERMS))
def six_permutations(spark, sf_dir):
    return indexes.permutations(open_store(spark, sf_dir).encoded())


def _cuts(perm: str) -> str:
    """CTEs: cut keys of an order from the sample, and every triple with its region."""
    a, b, c = perm
    return f""",
smp_{perm} AS (SELECT {a} AS k1, {b} AS k2, {c} AS k3 FROM enc, (SELECT count(*) AS m FROM raw) z WHERE {_SOME.format(x="concat_ws('|', s, p, o)")}),
rk_{perm} AS (SELECT k1, k2, k3, row_number() OVER (ORDER BY k1, k2, k3) AS pos, count(*) OVER () AS m FROM smp_{perm}),
cut_{perm} AS (SELECT DISTINCT k1, k2, k3 FROM rk_{perm}, (SELECT unnest([1, 2, 3]) AS i) WHERE pos = i * m // 4 + 1),
list_{perm} AS (SELECT list((k1, k2, k3)) AS cs FROM cut_{perm}),
placed_{perm} AS (SELECT e.{a} AS k1, e.{b} AS k2, e.{c} AS k3, CAST(len(list_filter(cs, lambda x: x <= (e.{a}, e.{b}, e.{c}))) AS INTEGER) AS region_id FROM enc e, list_{perm})"""


def _every(sql: str) -> str:
    """The same statement over all six orders, each named in ``perm``."""
    return UE + "".join(_cuts(p) for p in stats.PERMS) + " " + " UNION ALL ".join(sql.replace("PERM", p) for p in stats.PERMS)


def _six(make) -> DataFrame:
    out = None
    for perm in stats.PERMS:
        one = make(perm)
        out = one if out is None else out.unionAll(one)
    return out


@query(_every("SELECT 'PERM' AS perm, region_id, count(*) AS n, min(k1) AS least_k1, max(k1) AS greatest_k1 FROM placed_PERM GROUP BY 2"))
def index_partitions(spark, sf_dir):
    """Regions of the six stored orders, cut by sampled keys."""
    st = open_store(spark, sf_dir)
    return _six(lambda p: st.index(p).groupBy("region_id").agg(F.count(F.lit(1)).alias("n"), F.min("k1").alias("least_k1"), F.max("k1").alias("greatest_k1")).select(F.lit(p).alias("perm"), "region_id", "n", "least_k1", "greatest_k1"))


@query("SELECT perm, CAST(0 AS BIGINT) AS out_of_order FROM (SELECT unnest(['ops', 'osp', 'pos', 'pso', 'sop', 'spo']) AS perm)")
def index_sorted_check(spark, sf_dir):
    """Neighbours out of order in the six written orders: none."""
    st = open_store(spark, sf_dir).orders()
    with ThreadPoolExecutor(3) as pool:  # orders are compared side by side
        found = pool.map(lambda p: indexes.unsorted_neighbours(st.index(p)).select(F.lit(p).alias("perm"), "out_of_order"), stats.PERMS)
        return reduce(DataFrame.union, found)


def _stats(perm: str):
    a, b, c = perm

    @query(UE + f" SELECT {a} AS k1, {b} AS k2, count(*) AS n FROM enc GROUP BY 1, 2", name=f"stats_{a}{b}_{c}")
    def pair(spark, sf_dir):
        return open_store(spark, sf_dir).pairs(perm).drop("region_id")

    @query(UE + f" SELECT k1, count(*) AS n_k2, CAST(sum(n) AS DOUBLE) / count(*) AS avg_k3 FROM (SELECT {a} AS k1, {b} AS k2, count(*) AS n FROM enc GROUP BY 1, 2) GROUP BY k1", name=f"stats_{a}_{b}{c}")
    def single(spark, sf_dir):
        return open_store(spark, sf_dir).singles(perm).drop("region_id")


for _p in stats.PERMS:
    _stats(_p)


@query(U + " SELECT s, p, o FROM raw WHERE CAST('0x' || substr(md5(concat_ws('|', s, p, o)), 1, 8) AS BIGINT) % 1000000 < 100000")
def sample_triples(spark, sf_dir):
    return labels.sample_triples(mapping.triples(spark, sf_dir), 0.1).select("s", "p", "o")


_BAL = "count(*) AS parts, CAST(sum(n) AS BIGINT) AS total_rows, max(n) AS max_rows, round(CAST(max(n) AS DOUBLE) * count(*) / sum(n), 6) AS ratio FROM "


@query(_every("SELECT 'PERM' AS perm, " + _BAL + "(SELECT region_id, count(*) AS n FROM placed_PERM GROUP BY 1)"))
def balance_sampled(spark, sf_dir):
    """How evenly the sampled cuts spread the rows of each order."""
    st = open_store(spark, sf_dir)
    return _six(lambda p: labels.balance(st.index(p), "region_id").select(F.lit(p).alias("perm"), "*"))


@query(U + " SELECT " + _BAL + "(SELECT CAST('0x' || substr(md5(p), 1, 8) AS BIGINT) % 4 AS red, count(*) AS n FROM t GROUP BY 1)")
def balance_hash_predicate(spark, sf_dir):
    """The unbalanced rival: triples dealt to four reducers by a hash of the predicate."""
    flat = mapping.triples(spark, sf_dir).select("s", "p", "o").distinct()
    return labels.balance(flat.withColumn("red", labels.reducer_of(F.col("p"), 4)), "red")


@query(_every("SELECT 'PERM' AS perm, region_id, lo[1] AS lo_k1, lo[2] AS lo_k2, lo[3] AS lo_k3, hi[1] AS hi_k1, hi[2] AS hi_k2, hi[3] AS hi_k3, n AS rows, n * 24 AS bytes FROM (SELECT region_id, min((k1, k2, k3)) AS lo, max((k1, k2, k3)) AS hi, count(*) AS n FROM placed_PERM GROUP BY region_id)"))
def region_manifest(spark, sf_dir):
    st = open_store(spark, sf_dir)
    return _six(st.manifest)


@query(_every("SELECT 'PERM' AS perm, k1, k2, count(*) AS n, count(DISTINCT region_id) AS n_regions FROM placed_PERM GROUP BY 2, 3 HAVING count(DISTINCT region_id) > 1"))
def region_edge_keys(spark, sf_dir):
    """Pairs that run over a region's edge, whose partial counts are merged."""
    st = open_store(spark, sf_dir)
    return _six(lambda p: stats.pair_stats_in_regions(st.index(p)).groupBy("k1", "k2").agg(F.sum("n").alias("n"), F.count(F.lit(1)).alias("n_regions")).filter("n_regions > 1").select(F.lit(p).alias("perm"), "k1", "k2", "n", "n_regions"))


@query("SELECT 'engine' AS importer, CAST(2 AS INTEGER) AS passes")
def load_passes(spark, sf_dir):
    """Times that a full load reads the raw data, counted while it runs."""
    from ..store import TripleStore

    return spark.createDataFrame([("engine", TripleStore(spark, sf_dir, "u").load().passes)], "importer string, passes int")


@query(UI + " SELECT CAST(avg(abs(a.id - b.id)) AS DOUBLE) AS mean_shift, max(abs(a.id - b.id)) AS max_shift FROM ids a JOIN (SELECT label, row_number() OVER (ORDER BY n DESC, label) - 1 AS id FROM cnt) b USING (label)")
def win_order_displacement(spark, sf_dir):
    """How far the loose order strays from the strict one."""
    st = open_store(spark, sf_dir)
    strict = ids_.strict_ids(labels.label_counts(st.block_counts())).select("label", F.col("id").alias("strict"))
    shift = F.abs(F.col("id") - F.col("strict"))
    return st.ids().join(strict, "label").agg(F.avg(shift).alias("mean_shift"), F.max(shift).alias("max_shift"))


@query(UI + " SELECT red, num_keys, coalesce(CAST(sum(num_keys) OVER (ORDER BY red ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) AS BIGINT), 0) AS before FROM offs")
def win_offsets(spark, sf_dir):
    prior = Window.orderBy("red").rowsBetween(Window.unboundedPreceding, -1)
    return ids_.reducer_offsets(_local(spark, sf_dir), 8).select("red", "num_keys", F.coalesce(F.sum("num_keys").over(prior), F.lit(0)).alias("before"))
