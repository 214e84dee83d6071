"""Line-based text form of triples: writer, reader, and a data source for ``spark.read.format``."""

from __future__ import annotations

import io
import re
from dataclasses import dataclass

from pyarrow import fs
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, EqualTo, InputPartition
from pyspark.sql.functions import udtf

#: Fixed pattern of a line: subject, predicate, object (IRI, blank node, or literal with tag or type), full stop.
LINE = r'^\s*(<[^<>"{}|^`\\\x00-\x20]*>|_:\S+)\s+(<[^<>"{}|^`\\\x00-\x20]*>)\s+(<[^<>"{}|^`\\\x00-\x20]*>|_:\S+|"(?:[^"\\\n\r]|\\.)*"(?:@[A-Za-z]+(?:-[A-Za-z0-9]+)*|\^\^<[^<>]*>)?)\s*\.\s*(?:#.*)?$'
PREFIX = "urn:"


def escape(value: Column) -> Column:
    """Backslashes, quotes and line breaks of a literal as escapes."""
    out = F.replace(value, F.lit("\\"), F.lit("\\\\"))
    for plain, code in (('"', '\\"'), ("\n", "\\n"), ("\r", "\\r"), ("\t", "\\t")):
        out = F.replace(out, F.lit(plain), F.lit(code))
    return out


def unescape(value: Column) -> Column:
    """The literal's text; an escaped backslash is set aside so that it can't begin another escape."""
    aside = "\u0001"
    out = F.replace(value, F.lit("\\\\"), F.lit(aside))
    for plain, code in (('"', '\\"'), ("\n", "\\n"), ("\r", "\\r"), ("\t", "\\t")):
        out = F.replace(out, F.lit(code), F.lit(plain))
    return F.replace(out, F.lit(aside), F.lit("\\"))


def _iri(term: Column) -> Column:
    return F.concat(F.lit("<" + PREFIX), term, F.lit(">"))


def to_lines(triples: DataFrame) -> DataFrame:
    """(value): one line for each triple; quoted objects are literals, all else are IRIs."""
    literal = F.col("o").startswith('"')
    body = F.expr("substring(o, 2, length(o) - 2)")
    obj = F.when(literal, F.concat(F.lit('"'), escape(body), F.lit('"'))).otherwise(_iri(F.col("o")))
    return triples.select(F.concat(_iri(F.col("s")), F.lit(" "), _iri(F.col("p")), F.lit(" "), obj, F.lit(" .")).alias("value"))


def _term(raw: Column) -> Column:
    inner = F.regexp_replace(raw, r"^<(?:urn:)?(.*)>$", "$1")
    quoted = F.regexp_extract(raw, r'^"((?:[^"\\]|\\.)*)"', 1)
    return F.when(raw.startswith('"'), F.concat(F.lit('"'), unescape(quoted), F.lit('"'))).when(raw.startswith("<"), inner).otherwise(raw)


def parse(lines: DataFrame) -> tuple[DataFrame, DataFrame]:
    """(s, p, o, tag) of the good lines, and the bad lines as they are; blanks and remarks are neither."""
    rows = lines.filter(~F.col("value").rlike(r"^\s*(#.*)?$"))
    good = rows.filter(F.col("value").rlike(LINE))
    parts = good.select(*(F.regexp_extract("value", LINE, i).alias(c) for i, c in enumerate("spo", 1)))
    tag = F.regexp_extract("o", r'^"(?:[^"\\]|\\.)*"(@[A-Za-z0-9-]+|\^\^<[^<>]*>)$', 1)
    return parts.select(_term(F.col("s")).alias("s"), _term(F.col("p")).alias("p"), _term(F.col("o")).alias("o"), F.when(F.col("o").startswith('"'), tag).otherwise("").alias("tag")), rows.filter(~F.col("value").rlike(LINE))


def read(spark: SparkSession, path: str) -> tuple[DataFrame, DataFrame]:
    """Good triples with their block (file and split) and bad lines of a text folder."""
    return parse(spark.read.text(path))


def write(triples: DataFrame, path: str) -> None:
    to_lines(triples).write.text(path)


def _term_text(raw: str) -> str:
    """A term of a line in the engine's own form."""
    if raw[0] == "<":
        return raw[1:-1].removeprefix(PREFIX)
    if raw[0] == '"':
        body = raw[1 : raw.rindex('"')]
        plain = {"\\\\": "\\", '\\"': '"', "\\n": "\n", "\\r": "\r", "\\t": "\t"}
        return '"' + re.sub(r"\\.", lambda m: plain.get(m[0], m[0]), body) + '"'
    return raw


_PATTERN = re.compile(LINE)


class ParseLine:
    """Table function: a line of text to no or one row (s, p, o)."""

    def eval(self, line: str):
        m = _PATTERN.match(line or "")
        if m:
            yield tuple(_term_text(x) for x in m.groups())


ParseLine = udtf(ParseLine, returnType="s string, p string, o string")


@dataclass
class Stretch(InputPartition):
    """A stretch of one file: lines that begin in [begin, end)."""

    path: str
    begin: int
    end: int


class _Lines(DataSourceReader):
    """Reads files of any store that Arrow opens, cut into stretches; equality filters are applied while reading."""

    def __init__(self, options: dict):
        self.path = options["path"]
        self.size = int(options.get("stretch", 64 << 20))
        self.wanted: dict[str, str] = {}

    def pushFilters(self, filters):
        for f in filters:
            if isinstance(f, EqualTo) and len(f.attribute) == 1 and f.attribute[0] in ("s", "p", "o"):
                self.wanted[f.attribute[0]] = f.value
            else:
                yield f

    def partitions(self):
        store, path = fs.FileSystem.from_uri(self.path)
        info = store.get_file_info(path)
        files = [info] if info.is_file else store.get_file_info(fs.FileSelector(path, recursive=True))
        return [Stretch(f.path, i, min(f.size, i + self.size)) for f in files if f.is_file and f.base_name[:1] not in "._" for i in range(0, f.size, self.size)]

    def read(self, partition):
        store, _ = fs.FileSystem.from_uri(self.path)
        keep = [("spo".index(c), v) for c, v in self.wanted.items()]
        with store.open_input_file(partition.path) as f:
            # a line belongs to the stretch in which it begins
            at = partition.begin
            f.seek(max(0, at - 1))
            lines = io.BufferedReader(f, 1 << 20)
            if at > 0:
                at += len(lines.readline()) - 1
            while at < partition.end:
                raw = lines.readline()
                if not raw:
                    break
                at += len(raw)
                m = _PATTERN.match(raw.decode("utf-8", "replace").rstrip("\n"))
                if m:
                    row = tuple(_term_text(x) for x in m.groups())
                    if all(row[i] == v for i, v in keep):
                        yield row


class TripleLines(DataSource):
    """Format "triplelines" over a file or folder; :func:`source` registers it and turns filter pushdown on, which it needs."""

    @classmethod
    def name(cls):
        return "triplelines"

    def schema(self):
        return "s string, p string, o string"

    def reader(self, schema):
        return _Lines(self.options)


def source(spark: SparkSession, path: str, stretch: int = 64 << 20) -> DataFrame:
    """Good triples of a file or folder through the data source; equality filters are pushed into it."""
    spark.conf.set("spark.sql.python.filterPushdown.enabled", "true")
    spark.dataSource.register(TripleLines)
    return spark.read.format("triplelines").option("stretch", str(stretch)).load(path)
