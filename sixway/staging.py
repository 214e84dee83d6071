"""Tables that outlive a job: written to storage which driver and executors share, and read back."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession

_LOCAL: dict[str, str] = {}
#: Kinds of tables that only answers in the making need, and the folders of those written so far.
PASSING = ("found", "needed", "step", "ranges", "edges", "reach", "front", "answer")
_PASSED: list[str] = []


def root(spark: SparkSession) -> str:
    """The folder named in ``spark.checkpoint.dir``; only where none is named, a temporary one."""
    found = spark.conf.get("spark.checkpoint.dir", None)
    if not found:
        found = _LOCAL.setdefault("dir", "file://" + tempfile.mkdtemp(prefix="sixway-store-"))
    return found.rstrip("/")


def fresh(spark: SparkSession, what: str) -> str:
    return f"{root(spark)}/sixway-{what}-{uuid.uuid4().hex[:12]}"


def materialise(df: DataFrame, what: str, **options: str) -> DataFrame:
    """Write and read back; the schema is given, so nothing is inferred."""
    path = fresh(df.sparkSession, what)
    df.write.options(**options).parquet(path)
    if what in PASSING:
        _PASSED.append(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def clear_passing(spark: SparkSession) -> int:
    """Delete what earlier answers were made from, once they have been read; returns the number of folders."""
    n = 0
    while _PASSED:
        path = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(_PASSED.pop())
        path.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(path, True)
        n += 1
    return n
