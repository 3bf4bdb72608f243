"""Block pipelined evaluation with Structured Streaming.

``fused``: one query chains the stream-stream joins of one depth; its levels pipeline inside
every micro-batch, and state is not shared with other depths.

``Pipeline`` (linked): every shared wave is a query of its own; the files it commits are the stream
that its consumers read.  All queries run at once with continuous triggers, so a level starts when the
first block of the one before is committed, and each wave is computed once.  A query is stopped when its
producers are, it is idle, and it has read as many rows as they have written; the run ends with the last one.

A run may take as long as its input needs.  Time limits hold for a pause: when no micro-batch of any
query ends for so many seconds, that is an error.

State sits in the state store, partitioned by the join key.  Without watermarks it is kept for
the whole run; the rule that spares the larger side's tail has no streaming counterpart.  It is kept on disk,
and a micro-batch commits its changes only, so a batch costs about the same however much was read before.
"""

from __future__ import annotations

import contextlib
import json
import time
from collections.abc import Iterator
from datetime import UTC, datetime

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from ..shipping import ship_package
from ..sources.io import block_stream, to_blocks, write_blocks
from ..sources.scratch import Scratch

WAVE = "qid bigint, node bigint"

#: edges to a partition of a stream's state
STATE_ROWS = 500_000
_STATE = "spark.sql.streaming.stateStore"
#: state on disk in bounded memory, the changes of a batch in one file for each partition
STATE_CONF = {
    f"{_STATE}.providerClass": "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider",
    f"{_STATE}.rocksdb.changelogCheckpointing.enabled": "true",
    f"{_STATE}.rocksdb.boundedMemoryUsage": "true",
    "spark.sql.streaming.join.stateFormatVersion": "3",
}
#: on local folders commits take far less time than by Hadoop's default (flow_compose, six copies: 4.3 s of tasks against 116.8 s)
LOCAL_CONF = {"spark.sql.streaming.checkpointFileManagerClass": "org.apache.spark.sql.execution.streaming.checkpointing.FileSystemBasedCheckpointFileManager"}


@contextlib.contextmanager
def _settings(spark: SparkSession, folder: str, edges: int, least: int = 1) -> Iterator[None]:
    """Settings for streams over ``edges`` edges that are started inside; a stream keeps those it was started with.

    The partitions of the state follow the edges, ``least`` at least and never more than the session's.
    """
    name = "spark.sql.shuffle.partitions"
    parts = min(int(spark.conf.get(name)), max(least, -(-edges // STATE_ROWS)))
    listing = {"spark.sql.sources.parallelPartitionDiscovery.parallelism": str(spark.sparkContext.defaultParallelism)}  # else a task for every block
    wanted = STATE_CONF | (LOCAL_CONF if folder.startswith("file:") else {}) | listing | {name: str(parts)}
    before = {k: spark.conf.get(k, None) for k in wanted}
    try:
        for k, v in wanted.items():
            spark.conf.set(k, v)
        yield
    finally:
        for k, v in before.items():
            spark.conf.unset(k) if v is None else spark.conf.set(k, v)


def _files(spark: SparkSession, path: str, schema: str, per_batch: int) -> DataFrame:
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", per_batch).parquet(path)


def _run(stream: DataFrame, path: str):
    return stream.writeStream.format("parquet").option("checkpointLocation", f"{path}-state").option("path", path).outputMode("append").trigger(availableNow=True).start()


def _finish(query, timeout: float) -> None:
    """Wait for a bounded query; an error when no micro-batch ends for ``timeout`` seconds."""
    try:
        last, moved = None, time.monotonic()
        while not query.awaitTermination(1):
            progress = query.lastProgress
            batch = progress["batchId"] if progress else None
            if batch != last:
                last, moved = batch, time.monotonic()
            if time.monotonic() - moved > timeout:
                raise TimeoutError(f"the stream ended no batch for {timeout} seconds")
    finally:
        query.stop()


def _news(query, last: tuple | None) -> tuple[list[dict], tuple | None]:
    """What a query has reported since the report ``last``, oldest first, and the newest report."""
    reports, found, newest = query._jsq.recentProgress(), [], last
    for i in range(len(reports) - 1, -1, -1):
        key = reports[i].batchId(), reports[i].timestamp()
        if key == last:
            break
        newest = newest if found else key
        found.append(json.loads(reports[i].json()))
    return found[::-1], newest


def _make_folder(spark: SparkSession, path: str) -> None:
    """An empty folder: a stream can be opened on it before its producer has committed, and then sees committed files only."""
    where = spark._jvm.org.apache.hadoop.fs.Path(path)
    where.getFileSystem(spark._jsc.hadoopConfiguration()).mkdirs(where)


def blocked(edges: DataFrame, rows: int, scratch: Scratch) -> str:
    """Folder of block files of ``edges``."""
    path = f"{scratch.root}/blocks"
    write_blocks(to_blocks(edges, rows), path)
    return path


def fused(edges: DataFrame, bindings: DataFrame, depth: int, rows: int = 1000, per_batch: int = 4, timeout: float = 300) -> DataFrame:
    """(qid) of goals satisfied by a walk of exactly ``depth`` edges; one streaming query."""
    spark = edges.sparkSession
    scratch = Scratch(spark, "fused")
    path = blocked(edges, rows, scratch)
    keys = scratch.keep(bindings.select("qid", "a", "c"), "bindings")
    with _settings(spark, scratch.root, edges.count(), spark.sparkContext.defaultParallelism):
        stream = block_stream(spark, path, per_batch).join(F.broadcast(keys) if keys.count() <= 100_000 else keys, F.col("src") == F.col("a")).select("qid", "c", F.col("dst").alias("node"))
        for k in range(1, depth):
            following = block_stream(spark, path, per_batch).select(F.col("src").alias(f"s{k}"), F.col("dst").alias(f"d{k}"))
            stream = stream.join(following, stream["node"] == following[f"s{k}"]).select("qid", "c", F.col(f"d{k}").alias("node"))
        query = _run(stream.where("node = c").select("qid", "node"), f"{scratch.root}/out")
    _finish(query, timeout)
    return spark.read.schema(WAVE).parquet(f"{scratch.root}/out").select("qid").distinct()


OUT = "rows_out"


class Pipeline:
    """Linked queries for goals (qid, a, c) up to a depth cap.

    ``progress`` holds, for every micro-batch with rows, the query's name, the batch number, rows in
    and out, and its begin and end in seconds from the start of the run.
    """

    def __init__(self, edges: DataFrame, bindings: DataFrame, max_depth: int, rows: int = 1000, per_batch: int = 4):
        self.spark = edges.sparkSession
        self.scratch = Scratch(self.spark, "linked")
        self.max_depth, self.per_batch = max_depth, per_batch
        self.size = edges.count()
        self.blocks = blocked(edges, rows, self.scratch)
        self.keys = self.scratch.keep(bindings.select("qid", "a", "c").dropna().distinct(), "bindings")
        self.progress: list[dict] = []

    def _path(self, name: str) -> str:
        return f"{self.scratch.root}/{name}"

    def _wave(self, name: str) -> DataFrame:
        return _files(self.spark, self._path(name), WAVE, self.per_batch)

    def _names(self) -> list[str]:
        forward, backward = (self.max_depth + 1) // 2, self.max_depth // 2
        return [*(f"f{k}" for k in range(1, forward + 1)), *(f"b{k}" for k in range(1, max(1, backward) + 1)), *(f"hit{i}" for i in range(1, self.max_depth + 1))]

    def _streams(self) -> Iterator[tuple[str, list[str], DataFrame]]:
        """(name, waves that it reads, stream) of every shared wave and answer, in level order."""
        edges = lambda: block_stream(self.spark, self.blocks, self.per_batch)
        forward, backward = (self.max_depth + 1) // 2, self.max_depth // 2
        yield "f1", [], edges().join(self.keys, F.col("src") == F.col("a")).select("qid", F.col("dst").alias("node"))
        yield "b1", [], edges().join(self.keys, F.col("dst") == F.col("c")).select("qid", F.col("src").alias("node"))
        yield "hit1", [], edges().join(self.keys, (F.col("src") == F.col("a")) & (F.col("dst") == F.col("c"))).select("qid", F.col("dst").alias("node"))
        for k in range(2, max(forward, backward) + 1):
            for side, last, near, far in (("f", forward, "src", "dst"), ("b", backward, "dst", "src")):
                if k <= last:
                    grown = self._wave(f"{side}{k - 1}").join(edges(), F.col("node") == F.col(near)).select("qid", F.col(far).alias("node"))
                    yield f"{side}{k}", [f"{side}{k - 1}"], grown.dropDuplicates(["qid", "node"])
        for i in range(2, self.max_depth + 1):
            one, two = f"f{(i + 1) // 2}", f"b{i // 2}"
            right = self._wave(two).select(F.col("qid").alias("__q"), F.col("node").alias("__n"))
            yield f"hit{i}", [one, two], self._wave(one).join(right, (F.col("qid") == F.col("__q")) & (F.col("node") == F.col("__n"))).select("qid", "node")

    def run(self, deadline: float = 300) -> DataFrame:
        """(qid, depth) of all satisfied depths up to the cap; an error when no micro-batch ends for ``deadline`` seconds."""
        moved, zero = time.monotonic(), datetime.now(UTC)
        for name in self._names():
            _make_folder(self.spark, self._path(name))
        running, reads, batches, last, still, done, fed = {}, {}, {}, {}, {}, set(), 0
        self.progress = []
        try:
            with _settings(self.spark, self.scratch.root, self.size):
                base = self.spark.read.parquet(self.blocks).count()
                for name, waves, stream in self._streams():
                    counted = stream.observe(OUT, F.count("*").alias("n"))
                    path = self._path(name)
                    running[name] = counted.writeStream.format("parquet").option("checkpointLocation", f"{path}-state").option("path", path).outputMode("append").start()
                    reads[name] = waves
            while len(done) < len(running):
                if time.monotonic() - moved > deadline:
                    raise TimeoutError(f"the pipeline ended no batch for {deadline} seconds and is not at rest")
                time.sleep(0.1)
                for name, query in running.items():
                    if name in done:
                        continue
                    if error := query.exception():
                        raise error
                    status = query.status
                    news, last[name] = _news(query, last.get(name))
                    batches.setdefault(name, {}).update((p["batchId"], p) for p in news)
                    busy = news or status["isTriggerActive"] and status["isDataAvailable"]
                    still[name] = 0 if busy else still.get(name, 0) + 1
                    if still[name] >= 3 and done.issuperset(reads[name]) and self._has_read_all(name, reads[name], batches, base):
                        query.stop()  # an idle query would go on listing its input
                        done.add(name)
                if fed < (fed := self._fed(batches)):
                    moved = time.monotonic()
        finally:
            for query in running.values():
                query.stop()
        for name, found in batches.items():
            for number, p in found.items():
                if p["numInputRows"]:
                    start = (datetime.fromisoformat(p["timestamp"]) - zero).total_seconds()
                    self.progress.append({"name": name, "batch": number, "rows": p["numInputRows"], "out": self._out(p), "begin": start, "end": start + p["batchDuration"] / 1000})
        out = None
        for i in range(1, self.max_depth + 1):
            rows = self.spark.read.schema(WAVE).parquet(self._path(f"hit{i}")).select("qid", F.lit(i).alias("depth"))
            out = rows if out is None else out.unionByName(rows)
        return out.distinct()

    @staticmethod
    def _fed(batches: dict[str, dict]) -> int:
        """Micro-batches that read rows."""
        return sum(1 for found in batches.values() for p in found.values() if p["numInputRows"])

    @staticmethod
    def _out(p: dict) -> int:
        return p.get("observedMetrics", {}).get(OUT, {}).get("n", 0)

    def _has_read_all(self, name: str, waves: list[str], batches: dict[str, dict], base: int) -> bool:
        """Whether a query has read all blocks, if it reads them, and all that the waves it reads have written."""
        edges = 0 if name.startswith("hit") and name != "hit1" else base
        written = sum(self._out(p) for w in waves for p in batches.get(w, {}).values())
        return sum(p["numInputRows"] for p in batches.get(name, {}).values()) >= edges + written

    def timings(self) -> list[tuple[int, float | None, float]]:
        """(depth, response, execution): seconds to the first answers of each depth, and to the end of the work for all depths up to it."""
        rows, end = [], 0.0
        for i in range(1, self.max_depth + 1):
            own = [p for p in self.progress if p["name"] == f"hit{i}"]
            needed = {f"hit{i}", *(f"f{k}" for k in range(1, (i + 1) // 2 + 1)), *(f"b{k}" for k in range(1, i // 2 + 1))}
            end = max([end, *(p["end"] for p in self.progress if p["name"] in needed)])
            rows.append((i, min((p["end"] for p in own if p["out"]), default=None), end))
        return rows


def compose_stream(left: DataFrame, right: DataFrame, scratch: Scratch, rows: int = 1000, per_batch: int = 4, timeout: float = 300) -> DataFrame:
    """(src, dst): one primitive operation as a stream-stream join of two blocked relations."""
    spark = left.sparkSession
    kept = scratch.keep(left, "left-edges")  # not made anew for the blocks of each side
    sides = {"left": kept, "right": kept if right is left else scratch.keep(right, "right-edges")}
    for name, rel in sides.items():
        write_blocks(to_blocks(rel, rows), f"{scratch.root}/{name}")
    size = max(rel.count() for rel in sides.values())
    scratch.drop(*sides.values())
    with _settings(spark, scratch.root, size, spark.sparkContext.defaultParallelism):
        a = block_stream(spark, f"{scratch.root}/left", per_batch).select(F.col("src"), F.col("dst").alias("__mid"))
        b = block_stream(spark, f"{scratch.root}/right", per_batch).select(F.col("src").alias("__key"), F.col("dst"))
        query = _run(a.join(b, F.col("__mid") == F.col("__key")).select("src", "dst"), f"{scratch.root}/out")
    _finish(query, timeout)
    return spark.read.schema("src bigint, dst bigint").parquet(f"{scratch.root}/out").distinct()


def _follow(key, frames: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
    """Edges between consecutive events of one user; rows not after the last one seen before are late."""
    rows = pd.concat(list(frames)).sort_values(["ts", "event_id"])
    ts, event = rows["ts"].to_numpy().astype("datetime64[us]").astype("int64"), rows["event_id"].to_numpy().astype("int64")
    late = np.append(False, (ts[1:] == ts[:-1]) & (event[1:] == event[:-1]))
    if state.exists:
        last_ts, last_id = state.get
        late |= (ts < last_ts) | ((ts == last_ts) & (event <= last_id))
    fine = event[~late]
    chain = np.append([last_id], fine) if state.exists else fine
    if len(fine):
        state.update((int(ts[~late][-1]), int(fine[-1])))
    yield pd.DataFrame({"src": np.append(chain[:-1], event[late]).astype("int64"), "dst": pd.array([*chain[1:].tolist(), *[None] * int(late.sum())], dtype="Int64")})


def next_events(events: DataFrame) -> DataFrame:
    """Stream (event_id, user_id, ts) -> stream (src, dst), state per user; a late event is a row without ``dst``."""
    ship_package(events.sparkSession)
    return events.select("event_id", "user_id", "ts").groupBy("user_id").applyInPandasWithState(_follow, "src bigint, dst bigint", "ts bigint, event_id bigint", "append", GroupStateTimeout.NoTimeout)


def next_event_edges(events: DataFrame) -> DataFrame:
    """Streaming edge builder: the edges of ``next_events``; late events give none."""
    return next_events(events).where("dst is not null")


def windowed_counts(events: DataFrame, width: str = "1 hour", late: str = "1 hour") -> DataFrame:
    """Events per tumbling window and type, of a stream or a table; late rows of a stream beyond the watermark are dropped."""
    return events.withWatermark("ts", late).groupBy(F.window("ts", width), "event_type").agg(F.count("*").alias("n")).select("window.start", "event_type", "n")


def session_counts(events: DataFrame, gap: str = "1 hour", late: str = "1 hour") -> DataFrame:
    """Events per session of a user, of a stream or a table; a session ends when ``gap`` passes without an event."""
    return events.withWatermark("ts", late).groupBy("user_id", F.session_window("ts", gap)).agg(F.count("*").alias("n")).select("user_id", F.col("session_window.start").alias("start"), "n")


def run_to_table(stream: DataFrame, scratch: Scratch, name: str, schema: str, timeout: float = 300) -> DataFrame:
    """Run a bounded stream to its end and return what it wrote."""
    query = _run(stream, f"{scratch.root}/{name}")
    _finish(query, timeout)
    return stream.sparkSession.read.schema(schema).parquet(f"{scratch.root}/{name}")
