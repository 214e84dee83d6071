"""Where answers go: files of several kinds, and streams of them."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import types as T

KINDS = ("parquet", "csv", "json", "orc")


def write_answers(answers: DataFrame, kind: str, path: str, mode: str = "errorifexists") -> None:
    """Write a query's answers; text kinds carry the names of the variables."""
    if kind not in KINDS:
        raise ValueError(f"no such sink: {kind}")
    writer = answers.write.mode(mode)
    if kind == "csv":
        writer = writer.option("header", "true").option("escape", '"')
    writer.format(kind).save(path)


def read_back(spark: SparkSession, kind: str, path: str, schema: T.StructType) -> DataFrame:
    """Answers as they were written."""
    reader = spark.read.schema(schema)
    if kind == "csv":
        reader = reader.option("header", "true").option("escape", '"')
    return reader.format(kind).load(path)


def stream_answers(stream: DataFrame, kind: str, path: str, checkpoint: str) -> None:
    """Write a stream of answers batch by batch; a batch that runs again replaces its own folder."""

    def put(batch: DataFrame, number: int) -> None:
        write_answers(batch, kind, f"{path}/batch={number}", "overwrite")

    stream.writeStream.option("checkpointLocation", checkpoint).trigger(availableNow=True).foreachBatch(put).start().awaitTermination()
