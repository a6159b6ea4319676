"""Where rows come from and go to: tables, text, update files, stored views of any version, streams and their sinks."""

from __future__ import annotations

import uuid
from collections.abc import Callable, Iterator, Mapping, Sequence

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming import StreamingQuery

from livejoin.store import FileStore
from livejoin.zset import M, to_zset


def scan(spark: SparkSession, sf_dir: str, table: str, cols: Sequence[str], where: str | None = None) -> DataFrame:
    """Parquet with only the columns and row groups needed."""
    rows = spark.read.parquet(f"{sf_dir}/{table}.parquet")
    return (rows.where(where) if where else rows).select(*cols)


def scan_text(spark: SparkSession, path: str, fmt: str, schema: str) -> DataFrame:
    """CSV or JSON with a schema given, never inferred."""
    return spark.read.schema(schema).format(fmt).load(path)


def rows_to_zset(spark: SparkSession, rows: Sequence[tuple], schema: str) -> DataFrame:
    """Rows in memory as a multiset; with a column __m those are the multiplicities."""
    df = spark.createDataFrame(list(rows), schema)
    return to_zset(df, [c for c in df.columns if c != M], M if M in df.columns else None)


def write_updates(batches: Mapping[int, Mapping[str, DataFrame]] | Iterator[tuple[int, Mapping[str, DataFrame]]], path: str) -> None:
    """An update stream as files: one folder for each batch and atom."""
    for k, update in batches.items() if isinstance(batches, Mapping) else batches:
        for name, rows in update.items():
            rows.write.parquet(f"{path}/batch={k:08d}/atom={name}")


def scan_updates(spark: SparkSession, path: str) -> Iterator[tuple[int, dict[str, DataFrame]]]:
    """The updates of a folder in order, as (number, signed rows of each atom)."""
    root = spark._jvm.org.apache.hadoop.fs.Path(path)
    files = root.getFileSystem(spark._jsc.hadoopConfiguration())
    for batch in sorted(x.getPath().toString() for x in files.listStatus(root)):
        atoms = [x.getPath() for x in files.listStatus(spark._jvm.org.apache.hadoop.fs.Path(batch))]
        yield int(batch.rsplit("=", 1)[1]), {p.getName().split("=")[1]: spark.read.parquet(p.toString()) for p in atoms}


def stream_updates(spark: SparkSession, path: str, schema, max_files: int = 1) -> DataFrame:
    """A folder that rows are added to, as a stream of so many files at a time."""
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", max_files).parquet(path)


def rate_updates(spark: SparkSession, per_second: int, keys: int) -> DataFrame:
    """A synthetic stream (id, key, __m), for measuring."""
    rows = spark.readStream.format("rate-micro-batch").option("rowsPerBatch", per_second).load()
    return rows.select(F.col("value").alias("id"), (F.col("value") % keys).alias("key"), F.lit(1).cast("long").alias(M))


def read_view(store: FileStore, label: str, version: int | None = None) -> DataFrame:
    """A stored view, as of a version that hasn't been vacuumed."""
    from livejoin.state import View

    return View(store, label, (), store.segments(label, version)).whole()


def write_result(rows: DataFrame, path: str, by: Sequence[str] = (), order: Sequence[str] = ()) -> None:
    """A result on disk, one folder for each value of `by`, sorted inside."""
    out = rows.repartition(*by) if by else rows
    out = out.sortWithinPartitions(*by, *order) if order else out
    (out.write.partitionBy(*by) if by else out.write).parquet(path)


def stream_to(rows: DataFrame, sink: str | Callable[[DataFrame, int], None], log: str, path: str | None = None, mode: str = "append") -> StreamingQuery:
    """Runs a stream until it is drained. sink: parquet (into path), noop, memory (under the query's name), console, or a function of each batch and its number."""
    out = rows.writeStream.outputMode(mode).option("checkpointLocation", log).trigger(availableNow=True)
    if callable(sink):
        out = out.foreachBatch(sink)
    else:
        out = out.format(sink).queryName(f"livejoin_{uuid.uuid4().hex}" if sink == "memory" else None) if sink == "memory" else out.format(sink)
        out = out.option("path", path) if path else out
    query = out.start()
    query.awaitTermination()
    return query
