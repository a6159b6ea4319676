"""Where the tables of a state are kept: as files with versions, or in executors' memory and disks.

A kept table (segment) is dealt into buckets by a key, one folder for each bucket that has rows, sorted by the key inside. Whoever looks for a few keys reads the folders of their buckets and no others.
"""

from __future__ import annotations

import json
import uuid
from collections.abc import Iterable, Sequence
from concurrent.futures import ThreadPoolExecutor
from dataclasses import asdict, dataclass, field

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import DecimalType, FloatType, IntegralType, StructType

from livejoin.zset import zsemijoin

#: Used only where the session names no shared folder, as in tests on one machine.
OWN_SHARED_DIR = "/tmp/checkpoints/livejoin"
BUCKET = "__bucket"
#: Segments of one tier of sizes from which on they are folded into one; the smallest tier's size in bytes.
FOLD, SMALL = 8, 4 << 20
#: So many batch ids without a number are remembered.
REMEMBERED = 1024


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share, as the session names it. A cluster without one is refused: files in a machine's own folder would be lost to the others."""
    named = spark.conf.get("spark.checkpoint.dir", None)
    if not named and not spark.sparkContext.master.startswith("local"):
        raise RuntimeError("set spark.checkpoint.dir to a folder that all machines share")
    return (named or OWN_SHARED_DIR).rstrip("/")


def bucket_of(schema: StructType, key: Iterable[str], n: int) -> Column:
    """Bucket of a key; equal values of different whole-number types, or of float and double, fall into one."""

    def plain(v: str) -> Column:
        kind = schema[v].dataType
        if isinstance(kind, IntegralType):
            return F.col(v).cast("long")
        return F.col(v).cast("double") if isinstance(kind, FloatType) else F.col(v).cast("string") if isinstance(kind, DecimalType) else F.col(v)

    return F.pmod(F.hash(*[plain(v) for v in sorted(key)]), F.lit(n)).cast("int")


@dataclass(frozen=True)
class Segment:
    folder: str
    schema: str
    key: tuple[str, ...] = ()
    buckets: int = 0
    present: tuple[int, ...] = ()
    size: int = 0


def known_empty(z: DataFrame) -> bool:
    """Whether a kept table is known to have no rows, without a look at it."""
    segment = getattr(z, "_segment", None)
    return bool(segment and segment.key and not segment.present)


class MemoryStore:
    """Keeps tables persisted, each as a leaf of later plans: plans don't grow with the number of updates, and a lost part is computed again from its lineage, which does grow. For tests and short streams."""

    def keep(self, df: DataFrame, label: str, key: Sequence[str] = ()) -> DataFrame:
        held = df.persist().select("*")._jdf
        rows = held.queryExecution().toRdd()
        return DataFrame(df.sparkSession._jsparkSession.internalCreateDataFrame(rows, held.schema(), False), df.sparkSession)

    def keep_all(self, wanted: Sequence[tuple[DataFrame, str, Sequence[str]]]) -> list[DataFrame]:
        return [self.keep(*w) for w in wanted]

    def near(self, z: DataFrame, keys: DataFrame, on: Sequence[str], nullsafe: Iterable[str] = ()) -> DataFrame:
        """The tuples of z whose values of `on` are among the keys."""
        return zsemijoin(z, keys, on, nullsafe)

    def tier(self, z: DataFrame) -> int:
        return getattr(z, "_tier", 0)

    def folded(self, parts: Sequence[DataFrame], whole: DataFrame, label: str, key: Sequence[str]) -> DataFrame:
        out = self.keep(whole, label, key)
        out._tier = self.tier(parts[0]) + 1
        return out

    def commit(self, version: int, batch_id, views: dict[str, list[DataFrame]]) -> None:
        pass

    def knows(self, batch_id) -> bool:
        return False


@dataclass
class Batches:
    """Batches taken in: the highest number of each numbered source, and the last ids without a number."""

    numbered: dict[str, int] = field(default_factory=dict)
    named: list[str] = field(default_factory=list)

    def knows(self, batch_id) -> bool:
        return batch_id[1] <= self.numbered.get(batch_id[0], -1) if isinstance(batch_id, tuple) else batch_id in self.named

    def add(self, batch_id) -> None:
        if isinstance(batch_id, tuple):
            self.numbered[batch_id[0]] = max(batch_id[1], self.numbered.get(batch_id[0], -1))
        elif batch_id is not None:
            self.named = [*self.named, batch_id][-REMEMBERED:]


class FileStore:
    """Keeps each segment as Parquet folders, written once and never changed, and one manifest for each version.

    The manifest names all segments and what batches were taken in; it is written after the segments and under its final name in one step, so a crash leaves the version before it in force, and a batch delivered again is recognised. A batch id is a text, of which the last 1,024 are remembered, or (source, number) with rising numbers, of which the highest is. buckets: of each segment, fixed when the store is made; as many as the session's shuffle partitions by default.
    """

    def __init__(self, spark: SparkSession, path: str | None = None, buckets: int | None = None):
        self.spark = spark
        self.path = path or f"{shared_dir(spark)}/state-{uuid.uuid4().hex}"
        last = self.manifest() if path else None
        self.buckets = last["buckets"] if last else buckets or int(spark.conf.get("spark.sql.shuffle.partitions"))
        self.batches = Batches(**last["batches"]) if last else Batches()

    def keep(self, df: DataFrame, label: str, key: Sequence[str] = ()) -> DataFrame:
        folder = f"{self.path}/{''.join(c if c.isalnum() else '_' for c in label)}-{uuid.uuid4().hex}"
        key, schema = tuple(key), df.schema
        if not key:
            df.write.parquet(folder)
            return self.read(Segment(folder, schema.json(), size=self._size(folder)))
        dealt = df.withColumn(BUCKET, bucket_of(schema, key, self.buckets)).repartition(BUCKET).sortWithinPartitions(BUCKET, *sorted(key))
        dealt.write.partitionBy(BUCKET).parquet(folder)
        names = [x.getPath().getName() for x in self._files().listStatus(self._path(folder))]
        present = tuple(sorted(int(n.split("=")[1]) for n in names if n.startswith(f"{BUCKET}=")))
        return self.read(Segment(folder, schema.json(), key, self.buckets, present, self._size(folder)))

    def keep_all(self, wanted: Sequence[tuple[DataFrame, str, Sequence[str]]]) -> list[DataFrame]:
        """Several tables that don't depend on each other, written side by side."""
        if len(wanted) < 2:
            return [self.keep(*w) for w in wanted]
        with ThreadPoolExecutor(4) as pool:
            return list(pool.map(lambda w: self.keep(*w), wanted))

    def read(self, segment: Segment, buckets: Sequence[int] | None = None) -> DataFrame:
        """The rows of a segment, or of some of its buckets."""
        schema = StructType.fromJson(json.loads(segment.schema))
        asked = segment.present if buckets is None else buckets
        if segment.key and not asked:
            rows = self.spark.createDataFrame([], schema)
        elif buckets is None:
            rows = self.spark.read.schema(schema).parquet(segment.folder).select(*schema.names)
        else:
            rows = self.spark.read.schema(schema).option("basePath", segment.folder).parquet(*[f"{segment.folder}/{BUCKET}={b}" for b in asked]).select(*schema.names)
        if buckets is None:
            rows._segment = segment
        return rows

    def near(self, z: DataFrame, keys: DataFrame, on: Sequence[str], nullsafe: Iterable[str] = ()) -> DataFrame:
        """The tuples of z whose values of `on` are among the keys, read from those keys' buckets only."""
        segment = getattr(z, "_segment", None)
        if segment and segment.key and sorted(segment.key) == sorted(on) and len(segment.present) > 1:
            asked = self._buckets_of(keys, on, segment.buckets)
            hit = [b for b in segment.present if b in asked]
            if len(hit) < len(segment.present):
                z = self.read(segment, hit)
        return zsemijoin(z, keys, on, nullsafe)

    def _buckets_of(self, keys: DataFrame, on: Sequence[str], n: int) -> set[int]:
        """Buckets that have keys: at most n numbers, known from the keys' own folders if they are dealt alike."""
        own = getattr(keys, "_segment", None)
        if own and sorted(own.key) == sorted(on) and own.buckets == n:
            return set(own.present)
        known = keys.__dict__.setdefault("_asked", {})
        name = (n, *sorted(on))
        if name not in known:
            known[name] = {r[0] for r in keys.select(bucket_of(keys.schema, on, n)).distinct().collect()}
        return known[name]

    def tier(self, z: DataFrame) -> int:
        """Segments whose sizes differ by less than FOLD times are of one tier."""
        tier, size = 0, z._segment.size // SMALL
        while size:
            tier, size = tier + 1, size // FOLD
        return tier

    def folded(self, parts: Sequence[DataFrame], whole: DataFrame, label: str, key: Sequence[str]) -> DataFrame:
        return self.keep(whole, label, key)

    def commit(self, version: int, batch_id, views: dict[str, list[DataFrame]]) -> None:
        batches = Batches(dict(self.batches.numbered), list(self.batches.named))
        batches.add(batch_id)
        text = json.dumps({"version": version, "buckets": self.buckets, "batches": asdict(batches), "views": {k: [asdict(s._segment) for s in v] for k, v in views.items()}})
        path = self._path(f"{self.path}/manifest-{version:08d}.json")
        files, part = self._files(), self._path(f"{self.path}/.manifest-{uuid.uuid4().hex}")
        out = files.create(part, True)
        out.write(bytearray(text.encode()))
        out.close()
        if files.exists(path) or not files.rename(part, path):
            raise RuntimeError(f"version {version} was published by another writer")
        self.batches = batches

    def knows(self, batch_id) -> bool:
        return batch_id is not None and self.batches.knows(batch_id)

    def versions(self) -> list[int]:
        files, root = self._files(), self._path(self.path)
        names = [x.getPath().getName() for x in files.listStatus(root)] if files.exists(root) else []
        return sorted(int(n[len("manifest-") : -len(".json")]) for n in names if n.startswith("manifest-"))

    def manifest(self, version: int | None = None) -> dict | None:
        """That of a version, the latest by default; None if there is none."""
        versions = self.versions()
        if version is None and not versions:
            return None
        rows = self.spark.read.text(f"{self.path}/manifest-{versions[-1] if version is None else version:08d}.json", wholetext=True).collect()
        return json.loads(rows[0][0])

    def segments(self, label: str, version: int | None = None) -> list[DataFrame]:
        """The segments of a view in a version."""
        return [self.read(Segment(**{k: tuple(v) if isinstance(v, list) else v for k, v in s.items()})) for s in self.manifest(version)["views"][label]]

    def vacuum(self, versions: int = 2) -> int:
        """Deletes all manifests but the last few and all folders that those don't name; returns how many folders went. Tables read from an older version can't be read any more."""
        files, root = self._files(), self._path(self.path)
        keep = self.versions()[-versions:]
        named = {s["folder"].rsplit("/", 1)[-1] for v in keep for view in self.manifest(v)["views"].values() for s in view}
        gone = 0
        for x in files.listStatus(root):
            name = x.getPath().getName()
            if name.startswith("manifest-"):
                if int(name[len("manifest-") : -len(".json")]) not in keep:
                    files.delete(x.getPath(), False)
            elif name not in named and x.isDirectory():
                files.delete(x.getPath(), True)
                gone += 1
        return gone

    def _size(self, folder: str) -> int:
        return int(self._files().getContentSummary(self._path(folder)).getLength())

    def _path(self, name: str):
        return self.spark._jvm.org.apache.hadoop.fs.Path(name)

    def _files(self):
        return self._path(self.path).getFileSystem(self.spark._jsc.hadoopConfiguration())
