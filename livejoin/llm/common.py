"""What several operators of this subpackage share: tables, written intermediate results, connected components, packed blocks."""

from __future__ import annotations

import uuid
from collections.abc import Callable, Iterator

import pyarrow as pa
import zstandard
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

#: Used only where the session names no shared folder, as in tests on one machine.
OWN_SHARED_DIR = "/tmp/checkpoints/livejoin"
#: With it Spark deletes the shuffle files of an execution at its end, not when the driver next collects garbage.
CLEANUP = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_dir(spark: SparkSession) -> str:
    """The folder that all executors share, as the session names it; a cluster that names none is refused."""
    named = spark.conf.get("spark.checkpoint.dir", None)
    if not named and not spark.sparkContext.master.startswith("local"):
        raise RuntimeError("set spark.checkpoint.dir to a folder that all machines share")
    return (named or OWN_SHARED_DIR).rstrip("/")


def written(df: DataFrame, label: str) -> DataFrame:
    """Cuts the lineage: the rows are written once to the shared folder and read back, so a lost executor costs only its running tasks. Shuffle files of the write go with it."""
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/livejoin/{label}-{uuid.uuid4().hex}"
    before = spark.conf.get(CLEANUP, None)
    spark.conf.set(CLEANUP, "true")
    try:
        df.write.parquet(path)
    finally:
        spark.conf.unset(CLEANUP) if before is None else spark.conf.set(CLEANUP, before)
    out = spark.read.schema(df.schema).parquet(path)
    out._written = path
    return out


def discard(*tables: DataFrame) -> None:
    """Deletes written tables that nothing reads any more."""
    for df in tables:
        path = df.sparkSession._jvm.org.apache.hadoop.fs.Path(df._written)
        path.getFileSystem(df.sparkSession._jsc.hadoopConfiguration()).delete(path, True)


def components(edges: DataFrame, a: str = "a", b: str = "b", max_rounds: int = 60) -> DataFrame:
    """Connected components of an undirected graph given as (a, b) rows of long ids: one row (node, root) per node that has an edge; root is the smallest id reachable.

    Alternates two star contractions: each node hands its larger, then its smaller neighbours to the least id it knows, until the edges form stars. A round is two aggregations and two joins, the minimum being combined before the shuffle, so that a node of any degree is spread over tasks. Rounds grow with the logarithm of the longest path.
    """
    pairs = edges.select(F.col(a).cast("long").alias("u"), F.col(b).cast("long").alias("v")).where("u <> v").select(F.greatest("u", "v").alias("u"), F.least("u", "v").alias("v")).distinct()
    pairs, before = written(pairs, "components"), None
    for _ in range(max_rounds):
        sides = pairs.union(pairs.select("v", "u"))
        least = sides.groupBy("u").agg(F.least(F.min("v"), F.col("u")).alias("m"))
        large = sides.join(least, "u").where("v > u").select(F.col("v").alias("u"), F.col("m").alias("v")).where("u <> v").distinct()
        low = large.groupBy("u").agg(F.min("v").alias("m"))
        small = large.join(low, "u").where("v <> m").select(F.col("v").alias("u"), F.col("m").alias("v")).union(low.select("u", F.col("m").alias("v"))).where("u <> v").distinct()
        last, pairs = pairs, written(small, "components")
        discard(last)
        now = tuple(pairs.agg(F.count("*"), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).first())
        if now == before or not now[0]:
            break
        before = now
    else:
        raise RuntimeError(f"components: no end after {max_rounds} rounds")
    out = pairs.select(F.col("u").alias("node"), F.col("v").alias("root")).union(pairs.select(F.col("v").alias("node"), F.col("v").alias("root")).distinct())
    out._written = pairs._written
    return out


def blocks(df: DataFrame, pack: Callable[[pa.RecordBatch], bytes], label: str, block_bytes: int = 2 << 20, block_rows: int = 4096) -> DataFrame:
    """Packs the rows of df, as they are scanned, into blocks of about block_bytes (or block_rows rows) and writes them once: (block long, rows long, n_bytes long, data binary). No shuffle. A row larger than that is a block of its own."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            start = 0
            while start < batch.num_rows:
                rows = min(block_rows, batch.num_rows - start)
                while rows > 1 and batch.slice(start, rows).nbytes > block_bytes:
                    rows = max(1, min(rows - 1, int(rows * block_bytes / batch.slice(start, rows).nbytes)))
                part = batch.slice(start, rows)
                start += rows
                yield pa.RecordBatch.from_arrays([pa.array([rows], pa.int64()), pa.array([part.nbytes], pa.int64()), pa.array([pack(part)], pa.binary())], names=["rows", "n_bytes", "data"])

    packed = df.mapInArrow(run, "rows long, n_bytes long, data binary")
    return written(packed.select(F.monotonically_increasing_id().alias("block"), "rows", "n_bytes", "data"), label)


def squeeze(batch: pa.RecordBatch) -> bytes:
    """A record batch as compressed Arrow bytes."""
    sink = pa.BufferOutputStream()
    table = pa.Table.from_batches([batch]).combine_chunks()
    with pa.ipc.new_stream(sink, table.schema) as writer:
        for part in table.to_batches():
            writer.write_batch(part)
    return zstandard.ZstdCompressor(level=1).compress(sink.getvalue())


def unsqueeze(data: bytes) -> pa.Table:
    return pa.ipc.open_stream(zstandard.ZstdDecompressor().decompress(data)).read_all()
