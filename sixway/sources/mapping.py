"""Direct mapping of the given tables to triples, with deterministic blocks.

Entities are ``kind:key``, predicates are bare words, literals are quoted text. Every
table is scanned once: its row becomes an array of (predicate, object) that is exploded.
A block is a range of the table's key, so a second read gives every triple the same block.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: Keys in a block, and the room of block numbers that each table has.
BLOCK_KEYS, TABLE_STRIDE = 5_000, 1_000_000_000
DATASETS = {"u": ("region", "nation", "customer", "supplier", "part", "orders", "lineitem"), "y": ("documents", "labels", "pages", "conversations", "embeddings", "benchmark"), "s": ("events",)}
TABLES = [t for ts in DATASETS.values() for t in ts]
BLOCK_KEY = {"region": "r_regionkey", "nation": "n_nationkey", "customer": "c_custkey", "supplier": "s_suppkey", "part": "p_partkey", "orders": "o_orderkey", "lineitem": "l_orderkey", "documents": "doc_id", "labels": "doc_id", "pages": "page_id", "conversations": "conv_id", "embeddings": "vec_id", "benchmark": "item_id", "events": "event_id"}


def node(kind: str, key: str) -> Column:
    return F.concat(F.lit(kind + ":"), F.col(key).cast("string"))


def text(value: str | Column) -> Column:
    """A literal: the value's text in quotes."""
    return F.concat(F.lit('"'), (F.col(value) if isinstance(value, str) else value).cast("string"), F.lit('"'))


def money(name: str) -> Column:
    return text(F.col(name).cast("decimal(18,2)"))


def day(name: str) -> Column:
    return text(F.date_format(name, "yyyy-MM-dd"))


def cls(name: str) -> Column:
    return F.lit(name)


#: For each table: its subjects with their (predicate, object) pairs.
def _facts(table: str) -> list[tuple[Column, list[tuple[str, Column]]]]:
    if table == "region":
        return [(node("region", "r_regionkey"), [("type", cls("Region")), ("name", text("r_name"))])]
    if table == "nation":
        return [(node("nation", "n_nationkey"), [("type", cls("Nation")), ("name", text("n_name")), ("inRegion", node("region", "n_regionkey"))])]
    if table == "customer":
        return [(node("customer", "c_custkey"), [("type", cls("Customer")), ("name", text("c_name")), ("ofNation", node("nation", "c_nationkey")), ("segment", text("c_mktsegment")), ("balance", money("c_acctbal"))])]
    if table == "supplier":
        return [(node("supplier", "s_suppkey"), [("type", cls("Supplier")), ("name", text("s_name")), ("ofNation", node("nation", "s_nationkey")), ("balance", money("s_acctbal"))])]
    if table == "part":
        return [(node("part", "p_partkey"), [("type", cls("Part")), ("name", text("p_name")), ("brand", text("p_brand")), ("kind", text("p_type")), ("size", text("p_size")), ("price", money("p_retailprice"))])]
    if table == "orders":
        return [(node("order", "o_orderkey"), [("type", cls("Order")), ("placedBy", node("customer", "o_custkey")), ("status", text("o_orderstatus")), ("priority", text("o_orderpriority")), ("orderedOn", day("o_orderdate")), ("total", money("o_totalprice"))])]
    if table == "lineitem":
        return [(node("order", "l_orderkey"), [("includesPart", node("part", "l_partkey")), ("shippedBy", node("supplier", "l_suppkey"))]), (node("supplier", "l_suppkey"), [("supplies", node("part", "l_partkey"))])]
    if table == "documents":
        return [(node("doc", "doc_id"), [("type", cls("Document")), ("lang", text("lang")), ("source", text("source")), ("sameText", F.concat(F.lit("text:"), F.md5("text")))])]
    if table == "labels":
        return [(node("doc", "doc_id"), [("quality", text("quality")), ("toxic", text("toxic"))])]
    if table == "pages":
        return [(node("page", "page_id"), [("type", cls("Page")), ("url", text("url"))])]
    if table == "conversations":
        turn = F.concat(F.lit("turn:"), F.col("conv_id").cast("string"), F.lit("-"), F.col("turn").cast("string"))
        return [(turn, [("inConversation", node("conv", "conv_id")), ("role", text("role")), ("position", text("turn"))])]
    if table == "embeddings":
        return [(node("vec", "vec_id"), [("inClass", node("class", "label"))])]
    if table == "benchmark":
        return [(node("item", "item_id"), [("text", text("text"))])]
    if table == "events":
        return [(node("event", "event_id"), [("type", cls("Event")), ("byUser", node("user", "user_id")), ("eventType", text("event_type")), ("at", text(F.date_format("ts", "yyyy-MM-dd HH:mm:ss"))), ("amount", money("value")), ("propK", text(F.get_json_object("props", "$.k")))])]
    raise KeyError(table)


def _block(table: str) -> Column:
    return (F.lit(TABLES.index(table) * (TABLE_STRIDE // BLOCK_KEYS)) + F.floor(F.col(BLOCK_KEY[table]) / BLOCK_KEYS)).cast("int").alias("block_id")


def table_triples(spark: SparkSession, sf_dir: str, table: str) -> DataFrame:
    """(block_id, s, p, o) of one table, in one scan."""
    rows = spark.read.parquet(f"{sf_dir}/{table}.parquet")
    fact = F.array(*(F.struct(s.alias("s"), F.lit(p).alias("p"), o.alias("o")) for s, pairs in _facts(table) for p, o in pairs))
    if table == "pages":
        links = F.transform(F.regexp_extract_all("html", F.lit('href="([^"]*)"'), F.lit(1)), lambda x: F.struct(node("page", "page_id").alias("s"), F.lit("linksTo").alias("p"), F.concat(F.lit("path:"), x).alias("o")))
        fact = F.concat(fact, links)
    return rows.select(_block(table), F.explode(fact).alias("t")).select("block_id", "t.s", "t.p", "t.o").filter("s is not null and o is not null")


def _wide(table: str) -> tuple[list[Column], list[tuple[int, str, int]]]:
    """A table's label columns, each once, and its facts as (place of the subject, predicate, place of the object)."""
    columns: dict[str, Column] = {}
    for s, pairs in _facts(table):
        for x in (s, *(o for _, o in pairs)):
            columns.setdefault(str(x), x)
    at = list(columns).index
    return list(columns.values()), [(at(str(s)), p, at(str(o))) for s, pairs in _facts(table) for p, o in pairs]


#: Kind of a wide row that is one whole triple.
TRIPLE = -1


def shapes(dataset: str = "u") -> dict[int, list[tuple[int, str | None, int]]]:
    """For each kind of wide rows its facts; those of a whole triple have their predicate in a column of its own."""
    return {TABLES.index(t): _wide(t)[1] for t in DATASETS[dataset]} | {TRIPLE: [(0, None, 2)]}


def wide_triples(spark: SparkSession, sf_dir: str, dataset: str = "u") -> DataFrame:
    """The triples of :func:`triples` with one row for each row of a table: (block_id, kind, a0, a1 ..), to be read by :func:`shapes`."""
    most = max(3, *(len(_wide(t)[0]) for t in DATASETS[dataset]))
    names = [f"a{i}" for i in range(most)]

    def padded(columns: list[Column]) -> list[Column]:
        return [c.alias(n) for n, c in zip(names, [*columns, *[F.lit(None).cast("string")] * (most - len(columns))])]

    out = []
    for t in DATASETS[dataset]:
        if t == "pages":  # its links are a list
            out.append(table_triples(spark, sf_dir, t).select("block_id", F.lit(TRIPLE).alias("kind"), *padded([F.col(c) for c in "spo"])))
        else:
            out.append(spark.read.parquet(f"{sf_dir}/{t}.parquet").select(_block(t), F.lit(TABLES.index(t)).alias("kind"), *padded(_wide(t)[0])))
    return reduce(DataFrame.unionAll, out)


def triples(spark: SparkSession, sf_dir: str, dataset: str = "u") -> DataFrame:
    """Raw triples (with repetitions) of a dataset: ``u`` business, ``y`` documents and pages, ``s`` events."""
    return reduce(DataFrame.unionAll, (table_triples(spark, sf_dir, t) for t in DATASETS[dataset]))


def _b(table: str) -> str:
    return f"CAST({TABLES.index(table) * (TABLE_STRIDE // BLOCK_KEYS)} + floor({BLOCK_KEY[table]} / {BLOCK_KEYS}) AS INTEGER)"


def _n(kind: str, key: str) -> str:
    return f"concat('{kind}:', {key})"


def _l(value: str) -> str:
    return f"concat('\"', {value}, '\"')"


def _m(value: str) -> str:
    return _l(f"CAST({value} AS DECIMAL(18,2))")


def _each(table: str, subject: str, *pairs: tuple[str, str]) -> list[tuple[str, str, str, str]]:
    return [(table, subject, p, o) for p, o in pairs]


#: The same triples for DuckDB: (table, subject, predicate, object) of each kind of fact.
FACTS: dict[str, list[tuple[str, str, str, str]]] = {
    "u": _each("region", _n("region", "r_regionkey"), ("type", "'Region'"), ("name", _l("r_name")))
    + _each("nation", _n("nation", "n_nationkey"), ("type", "'Nation'"), ("name", _l("n_name")), ("inRegion", _n("region", "n_regionkey")))
    + _each("customer", _n("customer", "c_custkey"), ("type", "'Customer'"), ("name", _l("c_name")), ("ofNation", _n("nation", "c_nationkey")), ("segment", _l("c_mktsegment")), ("balance", _m("c_acctbal")))
    + _each("supplier", _n("supplier", "s_suppkey"), ("type", "'Supplier'"), ("name", _l("s_name")), ("ofNation", _n("nation", "s_nationkey")), ("balance", _m("s_acctbal")))
    + _each("part", _n("part", "p_partkey"), ("type", "'Part'"), ("name", _l("p_name")), ("brand", _l("p_brand")), ("kind", _l("p_type")), ("size", _l("p_size")), ("price", _m("p_retailprice")))
    + _each("orders", _n("order", "o_orderkey"), ("type", "'Order'"), ("placedBy", _n("customer", "o_custkey")), ("status", _l("o_orderstatus")), ("priority", _l("o_orderpriority")), ("orderedOn", _l("strftime(o_orderdate, '%Y-%m-%d')")), ("total", _m("o_totalprice")))
    + _each("lineitem", _n("order", "l_orderkey"), ("includesPart", _n("part", "l_partkey")), ("shippedBy", _n("supplier", "l_suppkey")))
    + _each("lineitem", _n("supplier", "l_suppkey"), ("supplies", _n("part", "l_partkey"))),
    "y": _each("documents", _n("doc", "doc_id"), ("type", "'Document'"), ("lang", _l("lang")), ("source", _l("source")), ("sameText", "concat('text:', md5(text))"))
    + _each("labels", _n("doc", "doc_id"), ("quality", _l("quality")), ("toxic", _l("toxic")))
    + _each("pages", _n("page", "page_id"), ("type", "'Page'"), ("url", _l("url")))
    + _each("(SELECT page_id, unnest(regexp_extract_all(html, 'href=\"([^\"]*)\"', 1)) AS x FROM pages)", _n("page", "page_id"), ("linksTo", "concat('path:', x)"))
    + _each("conversations", "concat('turn:', conv_id, '-', turn)", ("inConversation", _n("conv", "conv_id")), ("role", _l("role")), ("position", _l("turn")))
    + _each("embeddings", _n("vec", "vec_id"), ("inClass", _n("class", "label")))
    + _each("benchmark", _n("item", "item_id"), ("text", _l("text"))),
    "s": _each("events", _n("event", "event_id"), ("type", "'Event'"), ("byUser", _n("user", "user_id")), ("eventType", _l("event_type")), ("at", _l("strftime(ts, '%Y-%m-%d %H:%M:%S')")), ("amount", _m("value")), ("propK", _l("json_extract_string(props, '$.k')"))),
}


def _sql(dataset: str) -> str:
    """CTEs ``raw`` (with repetitions) and ``t`` (a set), to stand after WITH."""
    rows = [f"SELECT {_b('pages' if table.startswith('(') else table)} AS block_id, {s} AS s, '{p}' AS p, {o} AS o FROM {table}" for table, s, p, o in FACTS[dataset]]
    return "raw AS (\n  " + "\n  UNION ALL ".join(rows) + "),\nt AS (SELECT DISTINCT s, p, o FROM raw)"


SQL_U, SQL_Y, SQL_S = _sql("u"), _sql("y"), _sql("s")


def relation_sql(dataset: str, predicate: str, o: str | None = None) -> str:
    """Distinct (s, o) of one predicate, and one object, straight from the tables that hold it."""
    rows = [f"SELECT {subject} AS s, {obj} AS o FROM {table}" for table, subject, p, obj in FACTS[dataset] if p == predicate and (o is None or not obj.startswith("'") or obj == f"'{o}'")]
    return f"SELECT DISTINCT s, o FROM ({' UNION ALL '.join(rows) or 'SELECT NULL AS s, NULL AS o WHERE false'})" + (f" WHERE o = '{o}'" if o is not None else "")
