"""Deduplication as data arrives, with Structured Streaming."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.errors import AnalysisException
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from segdedup.operators import champions, dedupe, hooks
from segdedup.sources.tables import checkpointed


def shared_folder(spark: SparkSession, name: str) -> str:
    """A new folder that all executors see: under spark.checkpoint.dir where the session names one."""
    context = spark.sparkContext
    base = context.getConf().get("spark.checkpoint.dir") or context.getCheckpointDir()
    if base is None and not context.master.startswith("local["):
        raise RuntimeError("spark.checkpoint.dir must name a folder that all executors share")
    base = base or tempfile.mkdtemp(prefix="segdedup-")
    return f"{base}/{name}-{uuid.uuid4().hex}"


def run_to_end(stream: DataFrame, mode: str = "append", name: str = "sink") -> DataFrame:
    """Process all that is there now, then read what was written."""
    spark = stream.sparkSession
    out, state = shared_folder(spark, name), shared_folder(spark, f"{name}-state")
    stream.writeStream.outputMode(mode).format("parquet").option("path", out).option("checkpointLocation", state).trigger(availableNow=True).start().awaitTermination()
    return spark.read.schema(stream.schema).parquet(out)


def stored_rows(spark: SparkSession, folder: str, schema: str) -> list:
    """The rows of all folders in a folder that may not be there yet; a row per batch, so few."""
    try:
        return spark.read.schema(schema).parquet(f"{folder}/*").collect()
    except AnalysisException as missing:
        if missing.getCondition() != "PATH_NOT_FOUND":
            raise
        return []


class Ingest:
    """Inline ingest by micro-batch: choose champions in the stored index, compare, store, update.

    A batch holds whole segments, with seg_ids above all stored ones. Its hooks are looked up
    in the stored index and among its own earlier segments: the frame is cut over the stored
    list followed by the batch. Each batch writes versions of index and manifests under its own
    number, and last a commit of that number beside them. A batch looks at the newest commit
    below its own number, whoever wrote it, so a repeated batch and a new driver on the same
    folder go on where the last commit was.
    """

    def __init__(self, spark: SparkSession, folder: str, bits: int, cap: int, most: int):
        self.spark, self.folder, self.bits, self.cap, self.most = spark, folder, bits, cap, most

    def commits(self) -> list[int]:
        """The numbers of the batches that are wholly stored."""
        return sorted({r.number for r in stored_rows(self.spark, f"{self.folder}/commits", "number long")})

    def index(self, number: int | None = None) -> DataFrame | None:
        """The index as it stood before the batch of this number."""
        done = [n for n in self.commits() if number is None or n < number]
        return self.spark.read.parquet(f"{self.folder}/index/{done[-1]}") if done else None

    def candidates(self, own: DataFrame, index: DataFrame | None) -> DataFrame:
        fresh = own.select("seg_id", "hook", F.lit(True).alias("fresh"))
        rows = fresh
        if index is not None:
            stored = index.join(own.select("hook").distinct(), "hook", "left_semi").select(F.explode("manifests").alias("seg_id"), "hook", F.lit(False).alias("fresh"))
            rows = stored.unionByName(fresh)
        from pyspark.sql import Window

        frame = Window.partitionBy("hook").orderBy("seg_id").rowsBetween(-self.cap, -1)
        found = rows.withColumn("earlier", F.collect_list("seg_id").over(frame)).where("fresh")
        return found.select("seg_id", F.explode("earlier").alias("manifest_id"), "hook")

    def batch(self, seg_chunks: DataFrame, number: int) -> None:
        seg_chunks = checkpointed(seg_chunks)
        if seg_chunks.isEmpty():
            return
        own, old = hooks.segment_hooks(seg_chunks, self.bits), self.index(number)
        chosen = checkpointed(champions.choose_champions(self.candidates(own, old), self.most))
        lists = f"{self.folder}/manifests"
        seg_chunks.write.mode("overwrite").parquet(f"{lists}/batch={number}")
        wanted = chosen.select("manifest_id").distinct()
        stored = self.spark.read.option("basePath", lists).parquet(lists).drop("batch")
        champion_lists = stored.join(wanted, stored["seg_id"] == wanted["manifest_id"], "left_semi")
        both = champion_lists.unionByName(seg_chunks).dropDuplicates(["seg_id", "pos"])
        marked = dedupe.mark_against(both, chosen).join(seg_chunks.select("seg_id").distinct(), "seg_id", "left_semi")
        marked.write.mode("overwrite").parquet(f"{self.folder}/decisions/batch={number}")
        new = hooks.build_index(own, self.cap) if old is None else hooks.update_index(old, own, self.cap)
        new.write.mode("overwrite").parquet(f"{self.folder}/index/{number}")
        self.spark.range(1).select(F.lit(number).cast("long").alias("number")).coalesce(1).write.mode("overwrite").parquet(f"{self.folder}/commits/{number}")

    def decisions(self) -> DataFrame:
        return self.spark.read.parquet(f"{self.folder}/decisions").drop("batch")


def ingest(arrivals: DataFrame, folder: str, bits: int, cap: int, most: int) -> DataFrame:
    """Verdicts of a stream of segment chunks, all that is there now; the folder holds the store and the progress."""
    keeper = Ingest(arrivals.sparkSession, folder, bits, cap, most)
    query = arrivals.writeStream.foreachBatch(keeper.batch).option("checkpointLocation", f"{folder}/progress").trigger(availableNow=True).start()
    query.awaitTermination()
    return keeper.decisions()


def with_end(events: DataFrame, after: str) -> DataFrame:
    """The events and one row that is null but for its event time, ``after`` the last one's.

    As the last row of a bounded stream it takes the watermark past all windows of the events,
    which so are given out; its own window never is. An empty table gets a row without a time.
    """
    rest = [F.lit(None).cast(f.dataType).alias(f.name) for f in events.schema if f.name != "ts"]
    end = events.agg((F.max("ts") + F.expr(f"INTERVAL {after}")).alias("ts")).select("ts", *rest)
    return events.unionByName(end)


def windowed(events: DataFrame, width: str, slide: str | None = None, late: str = "1 hour") -> DataFrame:
    """Bytes and events per tumbling or sliding window of event time."""
    window = F.window("ts", width, slide) if slide else F.window("ts", width)
    rows = events.withWatermark("ts", late).groupBy(window).agg(F.count("*").alias("n"), F.sum(F.octet_length("props")).alias("bytes"))
    return rows.select(F.date_format("window.start", "yyyy-MM-dd HH:mm:ss").alias("start"), "n", "bytes")


def sessions(events: DataFrame, gap: str, late: str = "1 hour") -> DataFrame:
    rows = events.withWatermark("ts", late).groupBy(F.session_window("ts", gap), "user_id").agg(F.count("*").alias("n"))
    return rows.select("user_id", F.date_format("session_window.start", "yyyy-MM-dd HH:mm:ss.SSSSSS").alias("start"), "n")


def exact_stream_dedup(chunks: DataFrame, late: str = "2 days") -> DataFrame:
    """First copies only; the state is a full index of the watermark's reach."""
    return chunks.withWatermark("ts", late).dropDuplicatesWithinWatermark(["hash"])


def index_state(hooks_stream: DataFrame, cap: int) -> DataFrame:
    """(seg_id, manifest_id, hook): the capped index as state per hook.

    A lookup depends only on the order within its hook, so rows of a hook are taken in seg_id
    order within a batch and the state is the last ``cap`` ids.
    """
    import pandas as pd
    from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

    def step(key, frames, state: GroupState):
        held = list(state.get[0]) if state.exists else []
        ids = sorted(int(i) for f in frames for i in f["seg_id"])
        out = []
        for i in ids:
            out += [(i, m, key[0]) for m in held]
            if i not in held:
                held = (held + [i])[-cap:]
        state.update((held,))
        yield pd.DataFrame(out, columns=["seg_id", "manifest_id", "hook"])

    schema = "seg_id long, manifest_id long, hook string"
    return hooks_stream.groupBy("hook").applyInPandasWithState(step, schema, "ids array<long>", "append", GroupStateTimeout.NoTimeout)


class LateSplitter:
    """Rows behind the watermark go to a side output instead of being lost.

    The watermark is the largest event time of earlier batches less the delay, as the engine's
    own. Each batch is written under its number, and then its largest event time beside it, so a
    repeated batch overwrites itself and a new driver on the same folder goes on with the mark.
    """

    def __init__(self, folder: str, delay_us: int):
        self.folder, self.delay = folder, delay_us

    def batch(self, rows: DataFrame, number: int) -> None:
        spark, marks = rows.sparkSession, f"{self.folder}-marks"
        before = [r.top for r in stored_rows(spark, marks, "number long, top long") if r.number < number and r.top is not None]
        at = F.unix_micros("ts")
        late = at < F.lit(max(before) - self.delay) if before else F.lit(False)
        marked = rows.withColumn("late", F.coalesce(late, F.lit(False)))
        marked.write.mode("overwrite").partitionBy("late").parquet(f"{self.folder}/batch={number}")
        top = rows.agg(F.lit(number).cast("long").alias("number"), F.max(at).alias("top"))
        top.write.mode("overwrite").parquet(f"{marks}/{number}")

    def rows(self, spark: SparkSession) -> DataFrame:
        return spark.read.option("basePath", self.folder).parquet(f"{self.folder}/batch=*")


def expiring_index(hooks_stream: DataFrame, cap: int, keep: str, buckets: int = 512) -> DataFrame:
    """``index_state`` that forgets a hook once no segment has held it for ``keep`` of event time.

    hooks_stream: (ts, seg_id, hook). Retired streams so leave the state without a scan of it. A
    state is a bucket of hooks, each with its ids and its own time to go, since a call of Python for
    each hook costs far more than its rows; more hooks want more buckets.
    """
    import pandas as pd
    from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

    span = int(pd.Timedelta(keep).total_seconds() * 1000)

    def step(key, frames, state: GroupState):
        mark = state.getCurrentWatermarkMs()
        index: dict[str, tuple[list[int], int]] = {}
        if state.exists:
            hooks_, counts, ids, until = state.get
            at = 0
            for hook, n, end in zip(hooks_, counts, until):
                index[hook] = list(ids[at : at + n]), end
                at += n
        out: list[tuple] = []
        newest: dict[str, int] = {}
        if not state.hasTimedOut:
            rows = pd.concat(list(frames))
            times = rows["ts"].astype("datetime64[ms]").astype("int64").tolist()
            for i, ts, hook in sorted(zip(rows["seg_id"].tolist(), times, rows["hook"].tolist())):
                held = index[hook][0] if hook in index else []
                out += [(i, m, hook) for m in held]
                if i not in held:
                    held = (held + [i])[-cap:]
                newest[hook] = max(newest.get(hook, 0), ts)
                index[hook] = held, max(newest[hook], mark) + span
        # a hook with rows in this batch stays, whatever its time was
        index = {hook: x for hook, x in index.items() if hook in newest or x[1] >= mark}
        if index:
            state.update((list(index), [len(x[0]) for x in index.values()], [i for x in index.values() for i in x[0]], [x[1] for x in index.values()]))
            state.setTimeoutTimestamp(max(mark + 1, min(x[1] for x in index.values())))
        elif state.exists:
            state.remove()
        if out:
            yield pd.DataFrame(out, columns=["seg_id", "manifest_id", "hook"])

    schema, kept = "seg_id long, manifest_id long, hook string", "hooks array<string>, counts array<int>, ids array<long>, until array<long>"
    rows = hooks_stream.withWatermark("ts", "0 seconds").withColumn("bucket", F.pmod(F.xxhash64("hook"), F.lit(buckets)))
    return rows.groupBy("bucket").applyInPandasWithState(step, schema, kept, "append", GroupStateTimeout.EventTimeTimeout)
