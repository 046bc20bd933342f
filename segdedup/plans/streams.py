"""Streaming queries, run to completion, and the SQL face."""

from __future__ import annotations

from pyspark.sql import functions as F

from segdedup.functions import sqlfuncs
from segdedup.plans import catalogue as c
from segdedup.plans import oracles as sql
from segdedup.plans.catalogue import hexed, query
from segdedup.sources.tables import load
from segdedup.streaming import ingest as s


def _replay(spark, df, name, files=3, by="seg_id"):
    """A stored copy of the frame as a stream of some files in order."""
    folder = s.shared_folder(spark, name)
    df.repartitionByRange(files, by).write.parquet(folder)
    return spark.readStream.schema(df.schema).option("maxFilesPerTrigger", 1).parquet(folder)


def _events(spark, d, end=False):
    """The events as a stream of one file: all in one batch, so nothing comes late; with a row that ends all windows."""
    rows = load(spark, d, "events").withColumn("ts", F.col("ts").cast("timestamp"))
    rows = s.with_end(rows, "1 day") if end else rows
    folder = s.shared_folder(spark, "events")
    rows.coalesce(1).write.parquet(folder)
    return spark.readStream.schema(rows.schema).parquet(folder)


_VERDICT_SQL = "SELECT seg_id, pos, h AS hash, len, verdict FROM dec"


@query(sql.decided(_VERDICT_SQL))
def stream_ingest(spark, d):
    """Whole segments arriving in three micro-batches, each for a new driver's object, give the batch verdicts."""
    rows = c.seg_chunks(spark, d)
    folder = s.shared_folder(spark, "arrivals")
    # one file per batch of whole segments, oldest first
    store = s.shared_folder(spark, "ingest")
    bound = 20 * (1 << 32)
    for i, part in enumerate((F.col("seg_id") < bound, (F.col("seg_id") >= bound) & (F.col("seg_id") < 3 * bound), F.col("seg_id") >= 3 * bound)):
        rows.where(part).coalesce(1).write.mode("append").parquet(folder)
        arrivals = spark.readStream.schema(rows.schema).parquet(folder)
        done = s.ingest(arrivals, store, c.BITS, c.CAP, c.MOST)
    return done.select("seg_id", "pos", hexed(), "len", "verdict")


@query(sql.segmented("SELECT seg_id, m AS manifest_id, hook FROM cand", sql.hooked(2), sql.found(2)))
def stream_index_state(spark, d):
    own = c.seg_hooks(spark, d, 2).select("seg_id", hexed("hook"))
    return s.run_to_end(s.index_state(_replay(spark, own.orderBy("seg_id").coalesce(1), "hooks", 1), 2), name="index-state")


@query("SELECT sha1(event_type || '|' || props) AS hash FROM events GROUP BY 1")
def stream_exact_dedup(spark, d):
    rows = _events(spark, d).select("ts", F.sha1(F.encode(F.concat("event_type", F.lit("|"), "props"), "UTF-8")).alias("hash"))
    return s.run_to_end(s.exact_stream_dedup(rows, "60 days"), name="exact").select("hash")


_TUMBLING = "SELECT strftime(date_trunc('hour', ts), '%Y-%m-%d %H:%M:%S') AS start, count(*) AS n, sum(octet_length(encode(props)))::BIGINT AS bytes FROM events GROUP BY 1"
_SLIDING = """SELECT strftime(time_bucket(INTERVAL 15 minutes, ts) - k * INTERVAL 15 minutes, '%Y-%m-%d %H:%M:%S') AS start, count(*) AS n, sum(octet_length(encode(props)))::BIGINT AS bytes
FROM events, range(4) AS steps(k) GROUP BY 1"""
_SESSION = """WITH e AS (SELECT user_id, ts, ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts) > INTERVAL 30 minutes AS apart FROM events),
n AS (SELECT user_id, ts, count(*) FILTER (apart) OVER (PARTITION BY user_id ORDER BY ts) AS session FROM e)
SELECT user_id, strftime(min(ts), '%Y-%m-%d %H:%M:%S.%f') AS start, count(*) AS n FROM n GROUP BY user_id, session"""


@query(_TUMBLING)
def stream_tumbling(spark, d):
    return s.run_to_end(s.windowed(_events(spark, d, end=True), "1 hour"), name="tumbling")


@query(_SLIDING)
def stream_sliding(spark, d):
    return s.run_to_end(s.windowed(_events(spark, d, end=True), "1 hour", "15 minutes"), name="sliding")


@query(_SESSION)
def stream_session(spark, d):
    return s.run_to_end(s.sessions(_events(spark, d, end=True), "30 minutes"), name="session")


@query(_TUMBLING)
def batch_tumbling(spark, d):
    return s.windowed(load(spark, d, "events").withColumn("ts", F.col("ts").cast("timestamp")), "1 hour")


_LATE = """WITH e AS (SELECT event_id, epoch_us(ts) AS t, event_id % 3 AS b FROM events),
m AS (SELECT b, max(t) AS top FROM e GROUP BY b)
SELECT coalesce(t < (SELECT max(top) FROM m WHERE m.b < e.b) - 864000000000, false) AS late, count(*) AS n FROM e GROUP BY 1"""


@query(_LATE)
def stream_late(spark, d):
    """Every third event a batch; each for a new driver's object; those over ten days behind the watermark go to a side output."""
    rows = load(spark, d, "events").withColumn("ts", F.col("ts").cast("timestamp"))
    part = F.col("event_id") % 3
    folder, out = s.shared_folder(spark, "late-in"), s.shared_folder(spark, "late-out")
    for b in range(3):
        splitter = s.LateSplitter(out, 864_000_000_000)
        rows.where(part == b).coalesce(1).write.mode("append").parquet(folder)
        stream = spark.readStream.schema(rows.schema).parquet(folder)
        stream.writeStream.foreachBatch(splitter.batch).option("checkpointLocation", f"{splitter.folder}-progress").trigger(availableNow=True).start().awaitTermination()
    return splitter.rows(spark).groupBy(F.col("late").cast("boolean").alias("late")).agg(F.count("*").alias("n"))


@query()
def stream_expiring_index(spark, d):
    """The index as state that forgets hooks not seen for some days."""
    own = c.seg_hooks(spark, d, 2).select("seg_id", hexed("hook"))
    timed = own.withColumn("ts", F.timestamp_seconds(F.floor(F.col("seg_id") / F.lit(1 << 32)) * 86400))
    return s.run_to_end(s.expiring_index(_replay(spark, timed, "timed", 2), 2, "20 days"), name="expiring")


@query()
def stream_static_join(spark, d):
    """Arriving hooks against a stored index."""
    own = c.seg_hooks(spark, d).select("seg_id", hexed("hook"))
    bound = 40 * (1 << 32)
    from segdedup.operators.hooks import build_index

    index = build_index(own.where(F.col("seg_id") < bound), 1)
    arriving = _replay(spark, own.where(F.col("seg_id") >= bound), "arriving")
    return s.run_to_end(arriving.join(index, "hook").select("seg_id", F.explode("manifests").alias("manifest_id"), "hook"), name="static")


@query(sql.segmented("SELECT stream_seq, seg_no, min(chunk_no) AS first_chunk, count(*)::INT AS n_chunks, any_value(cut) AS cut FROM sc GROUP BY stream_seq, seg_no"))
def sql_udtf_segments(spark, d):
    sqlfuncs.register(spark)
    c.lines(spark, d).createOrReplaceTempView("t_chunks")
    return spark.sql("SELECT * FROM segment_stream(TABLE(t_chunks) PARTITION BY (stream_seq) ORDER BY (chunk_no), 32)")


@query(sql.segmented("SELECT count(*) AS n FROM hk", sql.hooked(3)))
def sql_is_hook(spark, d):
    sqlfuncs.register(spark)
    c.seg_chunks(spark, d).createOrReplaceTempView("t_seg_chunks")
    return spark.sql("SELECT count(*) AS n FROM (SELECT DISTINCT seg_id, hash FROM t_seg_chunks WHERE is_hook(hash, 3))")


@query()
def sql_cut_bytes(spark, d):
    sqlfuncs.register(spark)
    load(spark, d, "documents").createOrReplaceTempView("t_documents")
    return spark.sql("SELECT doc_id, chunk_no, byte_off, len, sha1 FROM t_documents, LATERAL cut_bytes(encode(text, 'UTF-8'), 128)")
