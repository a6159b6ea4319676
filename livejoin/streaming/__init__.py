"""Updates from streams."""

from __future__ import annotations

from collections.abc import Callable, Mapping

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from livejoin.enumerate import enumerate_delta_batch
from livejoin.jointree import JoinTree
from livejoin.maintain import apply_update
from livejoin.query import ConjunctiveQuery
from livejoin.sources import stream_to
from livejoin.state import TreeState, build_state, load_atom
from livejoin.store import FileStore
from livejoin.zset import M, negate, zadd

#: Batches after which folders that no recent version names are deleted.
VACUUM = 32


def run_stream(spark: SparkSession, query: ConjunctiveQuery, tree: JoinTree, first: Mapping[str, DataFrame], stream: DataFrame, atom: str, base: str, on_result: Callable[[DataFrame, int], None] | None = None, sign: str | None = None, validate: bool = False) -> TreeState:
    """Feeds a state with what a stream has for one atom until it is drained, and returns it.

    The state lies in `base`. Where there is none yet it is built from `first`; else its latest version is opened and goes on from there, so a run that was cut off, at whatever point, is taken up by starting it again. State and stream log both know a batch by its number: a batch delivered again is passed over. sign: SQL over the stream's columns, positive for rows that come in and negative for rows that go out; without it all come in. on_result: called with the change of the result by each batch and the batch's number; it is called again for a batch whose version was published just before a crash, with no rows.
    """
    store = FileStore(spark, f"{base}/state")
    held = {"state": TreeState.open(query, tree, store) if store.versions() else build_state(query, tree, first, store)}
    source = query.atom(atom)
    rows_of = lambda batch: load_atom(batch.sparkSession, source, {source.tables[0]: batch}, query)

    def feed(batch: DataFrame, number: int) -> None:
        rows = rows_of(batch) if sign is None else zadd(rows_of(batch.where(f"({sign}) > 0")), negate(rows_of(batch.where(f"({sign}) < 0"))))
        if on_result:
            held["state"], change = enumerate_delta_batch(held["state"], {atom: rows}, validate, (atom, number))
            on_result(change, number)
        else:
            held["state"], _ = apply_update(held["state"], {atom: rows}, (atom, number), validate)
        if number % VACUUM == VACUUM - 1:
            store.vacuum()

    stream_to(stream, feed, f"{base}/log")
    return held["state"]


def late_split(stream: DataFrame, at: str, delay: str, base: str, on_late: Callable[[DataFrame], None]) -> Callable[[DataFrame, int], DataFrame]:
    """For foreachBatch: gives of each batch the rows in time and hands the late ones to on_late, to be counted, stored, or taken in as a correction (to a state they are an update like any other). Late are rows older than the newest of the batches before by more than the delay, as with a watermark. The newest time is kept in `base`, one file for each batch, so a batch delivered again is split alike."""
    spark = stream.sparkSession

    def split(batch: DataFrame, number: int) -> DataFrame:
        kind = batch.schema[at].dataType.simpleString()
        newest = spark.read.schema(f"t {kind}").parquet(*[f"{base}/newest-{number - 1}"]).first()[0] if number else None
        top = batch.agg(F.max(at).alias("t"))
        if newest is not None:
            top = top.select(F.greatest("t", F.lit(newest).cast(kind)).alias("t"))
        top.coalesce(1).write.mode("overwrite").parquet(f"{base}/newest-{number}")
        if newest is None:
            return batch
        line = F.lit(newest).cast(kind) - F.expr(f"INTERVAL {delay}")
        on_late(batch.where(F.col(at) < line))
        return batch.where((F.col(at) >= line) | F.col(at).isNull())

    return split


def expiring(rows: DataFrame, at: str, last, now, horizon: int) -> DataFrame:
    """Signed rows that move a sliding content from (last - horizon, last] to (now - horizon, now]: what has come in, and what has gone out. Times are numbers; last is None at the start."""
    held = rows.where((F.col(at) > now - horizon) & (F.col(at) <= now)).withColumn(M, F.lit(1).cast("long"))
    if last is None:
        return held
    gone = rows.where((F.col(at) > last - horizon) & (F.col(at) <= last)).withColumn(M, F.lit(-1).cast("long"))
    return zadd(held, gone)


def stateful_join(stream: DataFrame, key: str = "C", rels: tuple[str, ...] = ("left", "right")) -> DataFrame:
    """A star join on one variable, kept in the streaming state of each key: rows (key, rel, id, m) in, changes (key, one column for each rel, m) of the result out. All views of this simple tree hold the key, so one partitioning serves them. A batch's rows are summed for each rel and id and taken rel by rel, each against the others as they are by then; arrays do the work, a key's state is its ids and numbers. Keys whose state outgrows a task belong in a stored tree."""
    state_type = "rel array<int>, id array<long>, m array<long>"

    def summed(ids: np.ndarray, m: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Each id once with the sum of its numbers, none of them zero."""
        order = np.argsort(ids, kind="stable")
        ids, m = ids[order], m[order]
        starts = np.flatnonzero(np.append(True, ids[1:] != ids[:-1])) if len(ids) else np.zeros(0, np.int64)
        m = np.add.reduceat(m, starts) if len(ids) else m
        return ids[starts][m != 0], m[m != 0]

    def change(k, batches, state):
        none = np.zeros(0, np.int64)
        rel, ids, m = [np.asarray(x, np.int64) for x in state.get] if state.exists else [none] * 3
        held = [(ids[rel == r], m[rel == r]) for r in range(len(rels))]
        parts = list(batches)
        names = np.concatenate([p["rel"].to_numpy() for p in parts])
        new_ids, new_m = (np.concatenate([p[c].to_numpy(np.int64) for p in parts]) for c in ("id", "m"))
        out = []
        for r, name in enumerate(rels):
            mine = summed(new_ids[names == name], new_m[names == name])
            if not len(mine[0]):
                continue
            sides = [mine if x == r else held[x] for x in range(len(rels))]
            at = np.indices([len(s[0]) for s in sides]).reshape(len(rels), -1)
            if at.shape[1]:
                out.append([sides[x][0][at[x]] for x in range(len(rels))] + [np.prod([sides[x][1][at[x]] for x in range(len(rels))], axis=0)])
            held[r] = summed(*(np.append(old, more) for old, more in zip(held[r], mine, strict=True)))
        state.update((np.repeat(np.arange(len(rels)), [len(h[0]) for h in held]).tolist(), *(np.concatenate([h[c] for h in held]).tolist() for c in (0, 1))))
        if out:
            found = [np.concatenate(x) for x in zip(*out, strict=True)]
            yield pd.DataFrame({key: np.full(len(found[0]), k[0], np.int64)} | dict(zip((*rels, "m"), found, strict=True)))

    columns = "".join(f"{r} long, " for r in rels)
    return stream.groupBy(key).applyInPandasWithState(change, f"{key} long, {columns}m long", state_type, "append", "NoTimeout")
