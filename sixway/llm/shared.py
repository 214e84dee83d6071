"""Storage that the driver and every executor can reach, and lineage cuts on it.

Intermediate tables go to the folder that the cluster names in
``spark.checkpoint.dir``. Only where the session names none (tests) is a folder
made on this machine.
"""

from __future__ import annotations

import os
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

_OWN: dict[str, str] = {}


def shared_root(spark: SparkSession) -> str:
    """Folder shared by driver and executors, as the session names it."""
    root = spark.conf.get("spark.checkpoint.dir", None)
    if not root:
        if "dir" not in _OWN:
            _OWN["dir"] = "file://" + tempfile.mkdtemp(prefix="sixway-")
        root = _OWN["dir"]
    return root.rstrip("/")


def new_folder(spark: SparkSession, what: str) -> str:
    """A fresh folder name below the shared root; nothing is made yet."""
    return f"{shared_root(spark)}/sixway-{what}-{uuid.uuid4().hex}"


def stage(spark: SparkSession, df: DataFrame, what: str) -> DataFrame:
    """Write ``df`` to shared storage and read it back: a lineage cut that outlives executors."""
    path = new_folder(spark, what)
    df.write.parquet(path)
    out = spark.read.schema(df.schema).parquet(path)
    out._sixway_path = path
    return out


def drop(spark: SparkSession, *staged: DataFrame) -> None:
    """Delete tables made by :func:`stage` once nothing will read them again."""
    for df in staged:
        path = getattr(df, "_sixway_path", None)
        if path:
            hadoop = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
            hadoop.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(hadoop, True)


def attach(rows: DataFrame, table: DataFrame, keys: list[str], size: str, head: int = 65_536) -> DataFrame:
    """Left join of ``rows`` with a staged ``table`` of unique keys, of which ``size`` says how many rows have each.

    While the table has at most ``head`` rows it is broadcast. Beyond that only its ``head``
    largest keys are, and the rest is joined by a shuffle, in which no key has more than one
    in ``head`` of all rows: a key that fills a third of the data never goes to one task.
    """
    if table.limit(head + 1).count() <= head:
        return rows.join(F.broadcast(table), keys, "left")
    top = stage(rows.sparkSession, table.orderBy(F.desc(size), *keys).limit(head), "head")
    more = [c for c in table.columns if c not in keys]
    first = rows.join(F.broadcast(top), keys, "left")
    others = table.join(F.broadcast(top.select(*keys)), keys, "left_anti")
    rest = first.filter(F.col(size).isNull()).drop(*more).join(others.hint("merge"), keys, "left")
    return first.filter(F.col(size).isNotNull()).unionByName(rest)


def open_shared(uri: str, mode: str):
    """Open a file of the shared folder from any task, whatever store it is in."""
    scheme, _, rest = uri.partition("://")
    if not rest or scheme == "file":
        path = rest if rest else uri.removeprefix("file:")
        if "w" in mode:
            os.makedirs(os.path.dirname(path), exist_ok=True)
        return open(path, mode)
    from pyarrow import fs

    store, path = fs.FileSystem.from_uri(uri)
    if "w" in mode:
        store.create_dir(os.path.dirname(path), recursive=True)
        return store.open_output_stream(path)
    return store.open_input_file(path)


def rename_shared(source: str, target: str) -> None:
    """Put a finished file in its place; a second attempt of the same task writes the same bytes."""
    scheme, _, rest = source.partition("://")
    if not rest or scheme == "file":
        os.replace(source.removeprefix("file://").removeprefix("file:"), target.removeprefix("file://").removeprefix("file:"))
        return
    from pyarrow import fs

    store, path = fs.FileSystem.from_uri(source)
    store.move(path, fs.FileSystem.from_uri(target)[1])
