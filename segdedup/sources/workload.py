"""Backup-like streams from the given tables, by arithmetic on hashes of keys."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from segdedup.sources.tables import load


@dataclass(frozen=True)
class Schedule:
    """weeks of five workdays after a first full; ``rate`` of 1000 documents change a day; full_daily: only fulls."""

    weeks: int = 2
    rate: int = 150
    full_daily: bool = False


def dice(*parts: Column | str | int) -> Column:
    """The leading 32 bits of the md5 of the joined parts."""
    text = F.concat(*(p.cast("string") if isinstance(p, Column) else F.lit(str(p)) for p in parts))
    return F.conv(F.left(F.md5(text.cast("binary")), F.lit(8)), 16, 10).cast("bigint")


def _changed(schedule: Schedule, day: Column) -> Column:
    """The document changes on this day."""
    on = dice(F.col("source"), ":on:", day) % 10 < 9
    return on & (dice(F.col("doc_id"), ":chg:", day) % 1000 < schedule.rate)


def _edits(schedule: Schedule, total: int) -> Column:
    """(day, op, place, passage) of every change of a document, from its keys and ``passages``; nothing moves."""
    days = F.filter(F.sequence(F.lit(1), F.lit(5 * schedule.weeks)), lambda d: _changed(schedule, d))
    passage = lambda d: F.element_at("passages", (dice(F.col("doc_id"), ":src:", d) % F.lit(total) + 1).cast("int"))
    return F.transform(days, lambda d: F.struct(d.alias("day"), (dice(F.col("doc_id"), ":op:", d) % 4).alias("op"), dice(F.col("doc_id"), ":pos:", d).alias("place"), passage(d).alias("passage")))


def _edited(text: Column, edit: Column) -> Column:
    b, n = edit["passage"], F.length(text)
    at = (edit["place"] % (n + 1)).cast("int")
    head, rest = F.substring(text, F.lit(1), at), F.substring(text, at + 1, n)
    over = F.substring(text, at + F.length(b) + 1, n)
    op = edit["op"]
    return F.when(op == 0, F.concat(text, b)).when(op == 1, F.concat(b, text)).when(op == 2, F.concat(head, b, rest)).otherwise(F.concat(head, b, over))


def snapshots(spark: SparkSession, sf_dir: str, schedule: Schedule = Schedule()) -> DataFrame:
    """(stream_seq, machine, day, kind): the plan of ``desktops``, a row per snapshot, without a look at any text."""
    docs, days = load(spark, sf_dir, "documents").select("doc_id", "source"), F.explode(F.sequence(F.lit(1), F.lit(5 * schedule.weeks))).alias("day")
    machines = docs.select("source").distinct()
    if schedule.full_daily:
        plan = machines.select("source", days).where(dice(F.col("source"), ":on:", F.col("day")) % 10 < 9).select("source", "day", F.lit("full").alias("kind"))
    else:
        daily = docs.select("doc_id", "source", days).where(_changed(schedule, F.col("day"))).select("source", "day").distinct()
        daily = daily if not load(spark, sf_dir, "benchmark").isEmpty() else daily.limit(0)
        last = Window.partitionBy("source", F.floor((F.col("day") - 1) / 5))
        plan = daily.withColumn("last", F.max("day").over(last)).select("source", "day", F.when(F.col("day") == F.col("last"), "full").otherwise("incr").alias("kind"))
    plan = plan.unionByName(machines.select("source", F.lit(0).alias("day"), F.lit("full").alias("kind")))
    # a row per snapshot: few, and numbered once
    return plan.select((F.row_number().over(Window.orderBy("day", "source")) - 1).alias("stream_seq"), F.col("source").alias("machine"), "day", "kind")


def desktops(spark: SparkSession, sf_dir: str, schedule: Schedule = Schedule(), beside: DataFrame | None = None) -> DataFrame:
    """Files of the snapshots of 20 desktops: (stream_seq, machine, day, kind, file_no, payload).

    A machine is a source; day 0 is a full of all its documents. On later days documents change
    by an inserted, appended, prepended or overwriting benchmark passage; the day's incremental
    has the changed ones. The last incremental of a week is replaced by a full. Each file is a
    header line and its text of that day, all edits applied in one expression. stream_seq
    numbers the snapshots by day, then machine. Texts are read once and never shuffled: the
    plan and the passages go to them. beside: (file_no, stores) where an entry of ``stores`` names a
    stream_seq; then only files with entries come, each with its own, and a text moves once to meet them.
    """
    docs = load(spark, sf_dir, "documents").select("doc_id", "source", F.coalesce("text", F.lit("")).alias("text"))
    more = []
    if beside is not None:
        docs, more = docs.join(beside.withColumnRenamed("file_no", "doc_id"), "doc_id"), ["stores"]
    items = load(spark, sf_dir, "benchmark")
    total = items.count()
    edits = F.array().cast("array<struct<day:int,op:bigint,place:bigint,passage:string>>")
    if total:
        passages = items.agg(F.transform(F.sort_array(F.collect_list(F.struct("item_id", "text"))), lambda x: x["text"]).alias("passages"), F.least(F.count("*"), F.lit(0)).alias("always"))
        # a key that is 0 for all: one row meets every document in a hash join
        docs = docs.withColumn("always", F.coalesce(F.col("doc_id") * 0, F.lit(0)).cast("long")).join(F.broadcast(passages), "always")
        edits = _edits(schedule, total)
    full = docs.select("doc_id", F.col("source").alias("machine"), "text", edits.alias("edits"), *more)
    rows = full.join(F.broadcast(snapshots(spark, sf_dir, schedule)), "machine").where((F.col("kind") == "full") | F.exists("edits", lambda e: e["day"] == F.col("day")))
    if more:
        rows = rows.withColumn("stores", F.filter("stores", lambda x: x["stream_seq"] == F.col("stream_seq"))).where(F.size("stores") > 0)
    until = F.filter("edits", lambda e: e["day"] <= F.col("day"))
    text = F.aggregate(until, F.col("text"), _edited)
    return _files(rows.select("stream_seq", "machine", "day", "kind", F.col("doc_id").alias("file_no"), text.alias("content"), *more))


def _files(rows: DataFrame) -> DataFrame:
    body = F.encode("content", "UTF-8")
    head = F.concat(F.lit("#"), F.col("file_no").cast("string"), F.lit(":"), F.octet_length(body).cast("string"), F.lit("\n"))
    return rows.withColumn("payload", F.encode(F.concat(head, F.col("content")), "UTF-8")).drop("content")


def natural(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Each source's documents in order as one stream, without headers or edits."""
    docs = load(spark, sf_dir, "documents")
    names = docs.select("source").distinct().withColumn("stream_seq", F.row_number().over(Window.orderBy("source")) - 1)
    return docs.join(F.broadcast(names), "source").select("stream_seq", F.col("source").alias("machine"), F.lit(0).alias("day"), F.lit("full").alias("kind"), F.col("doc_id").alias("file_no"), F.encode(F.coalesce("text", F.lit("")), "UTF-8").alias("payload"))


#: Tables of the server's database: the key that orders the rows, and the date from which a row is there, if any.
DATABASE = {"orders": ("o_orderkey", "o_orderdate"), "lineitem": ("l_orderkey", "l_shipdate"), "customer": ("c_custkey", None), "part": ("p_partkey", None), "supplier": ("s_suppkey", None)}


def _table_rows(spark: SparkSession, sf_dir: str, name: str, days: int) -> DataFrame:
    """(number, row, born): a table's rows as text, and the day from which each is there."""
    key, date = DATABASE[name]
    rows = load(spark, sf_dir, name)
    plain = {"double": lambda c: c.cast("decimal(15,2)").cast("string"), "timestamp": lambda c: F.date_format(c, "yyyy-MM-dd"), "timestamp_ntz": lambda c: F.date_format(c, "yyyy-MM-dd")}
    row = F.concat_ws("|", *(plain.get(kind, lambda c: c.cast("string"))(F.col(c)) for c, kind in rows.dtypes))
    born = F.lit(0)
    if date:
        at = F.unix_micros(F.col(date).cast("timestamp"))
        low, high = rows.select(at.alias("at")).agg(F.percentile_approx("at", 0.9), F.max("at")).first()
        low, high = low or 0, high or 0
        born = F.greatest(F.lit(0), F.ceil((at - F.lit(low)) / F.lit(max(1, high - low) / days))).cast("int")
    return rows.select(F.col(key).cast("long").alias("number"), row.alias("row"), born.alias("born"))


def _states(rows: DataFrame, days: int, edited: Column) -> DataFrame:
    """(…, day, content, new): rows as text on each day that has them; the ``edited`` ones see deletes and updates."""
    later = F.when(edited, F.sequence(F.lit(1), F.lit(days))).otherwise(F.array().cast("array<int>"))
    gone = F.try_element_at(F.filter(later, lambda d: dice(F.col("row"), ":del:", d) % 5000 == 0), F.lit(1))
    touched = F.filter(later, lambda d: dice(F.col("row"), ":upd:", d) % 2000 == 0)
    states = rows.withColumns({"gone": gone, "touched": touched}).withColumn("day", F.explode(F.sequence(F.lit(0), F.lit(days))))
    states = states.where((F.col("born") <= F.col("day")) & (F.col("gone").isNull() | (F.col("gone") > F.col("day"))))
    latest = F.array_max(F.filter("touched", lambda d: d <= F.col("day")))
    text = F.when(latest.isNotNull(), F.concat(F.col("row"), F.lit("|u"), latest.cast("string"))).otherwise(F.col("row"))
    return states.withColumns({"content": F.concat(text, F.lit("\n")), "new": (F.col("born") == F.col("day")) | F.coalesce(latest == F.col("day"), F.lit(False))})


def server(spark: SparkSession, sf_dir: str, days: int = 14) -> DataFrame:
    """Files of a database and mail server: fulls on days 0, 7, 14, incrementals between.

    The database is the rows of five tables, up to the day's cutoff where they have a date,
    less hash-picked deletes, with hash-picked updates; a file is a day's portion of a table's
    rows as text, by key and then by text. Each message is stored once. A row moves once, to
    its block, and has its days there.
    """
    mail = load(spark, sf_dir, "conversations").select((F.col("conv_id") * 1000 + F.col("turn")).alias("number"), F.coalesce("text", F.lit("")).alias("row"), (dice(F.col("conv_id"), ":", F.col("turn"), ":day") % (days + 1)).cast("int").alias("born"))
    rows = mail.select(F.lit(len(DATABASE)).alias("part"), "*")
    for part, name in enumerate(DATABASE):
        rows = rows.unionByName(_table_rows(spark, sf_dir, name, days).select(F.lit(part).alias("part"), "*"))
    # a file holds a hundred keys, so no group grows with the table; what is dealt by part and block is dealt by day, part and block too
    rows = rows.withColumn("block", F.floor(F.col("number") / 100)).repartition("part", "block")
    states = _states(rows, days, F.col("part") < len(DATABASE)).where((F.col("day") % 7 == 0) | F.col("new"))
    blocks = states.groupBy("day", "part", "block").agg(F.array_join(F.transform(F.sort_array(F.collect_list(F.struct("number", "content"))), lambda r: r["content"]), "").alias("content"))
    return blocks.select(F.col("day").alias("stream_seq"), F.lit("server").alias("machine"), "day", F.when(F.col("day") % 7 == 0, "full").otherwise("incr").alias("kind"), (F.col("part") * F.lit(1 << 40) + F.col("block")).alias("file_no"), F.encode("content", "UTF-8").alias("payload"))


def fileserver(spark: SparkSession, sf_dir: str, days: int = 10, mode: str = "all") -> DataFrame:
    """Daily fulls of web pages. mode all: 0.4 % of every file changes a day; some: 5 % of 20 % of the files."""
    pages = load(spark, sf_dir, "pages").select("page_id", F.coalesce("html", F.lit("")).alias("html"))
    daily = F.explode(F.sequence(F.lit(0), F.lit(days - 1)))
    share = 0.004 if mode == "all" else 0.05
    n = F.ceil(F.length("html") * share).cast("int")

    def overwrite(t: Column, d: Column) -> Column:
        at = (dice(F.col("page_id"), ":at:", d) % (F.length(t) + 1)).cast("int")
        fill = F.substring(F.repeat(F.md5(F.concat(F.col("page_id").cast("string"), F.lit(":"), d.cast("string")).cast("binary")), F.ceil(n / 32).cast("int") + 1), F.lit(1), n)
        hit = F.lit(True) if mode == "all" else dice(F.col("page_id"), ":hit:", d) % 5 == 0
        return F.when(hit, F.concat(F.substring(t, F.lit(1), at), fill, F.substring(t, at + n + 1, F.length(t)))).otherwise(t)

    rows = pages.select("page_id", "html", daily.alias("day"))
    text = F.aggregate(F.when(F.col("day") > 0, F.sequence(F.lit(1), F.col("day"))).otherwise(F.array().cast("array<int>")), F.col("html"), overwrite)
    return rows.select(F.col("day").alias("stream_seq"), F.lit("files").alias("machine"), "day", F.lit("full").alias("kind"), F.col("page_id").alias("file_no"), F.encode(text, "UTF-8").alias("payload"))


def control(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Vectors as bytes, one stream: data without duplicates."""
    rows = load(spark, sf_dir, "embeddings").where("embedding is not null")
    return rows.select(F.lit(0).alias("stream_seq"), F.lit("control").alias("machine"), F.lit(0).alias("day"), F.lit("full").alias("kind"), F.col("vec_id").alias("file_no"), F.encode(F.array_join(F.transform("embedding", lambda x: x.cast("string")), ","), "UTF-8").alias("payload"))


def prefix_shift(spark: SparkSession, sf_dir: str, prefix: int) -> DataFrame:
    """Two streams of each source: its documents, and the same behind ``prefix`` further bytes (the odd stream_seq)."""
    docs = load(spark, sf_dir, "documents").select("doc_id", F.col("source").alias("machine"), F.encode(F.coalesce("text", F.lit("")), "UTF-8").alias("payload"))
    names = docs.select("machine").distinct().withColumn("plain", 2 * (F.row_number().over(Window.orderBy("machine")) - 1))
    ahead = names.select((F.col("plain") + 1).alias("stream_seq"), "machine", F.lit(-1).cast("long").alias("file_no"), F.encode(F.substring(F.repeat(F.md5(F.lit("ahead").cast("binary")), prefix // 32 + 1), 1, prefix), "UTF-8").alias("payload"))
    own = docs.join(F.broadcast(names.withColumnRenamed("machine", "name")), F.col("machine").eqNullSafe(F.col("name")))
    both = own.select(F.explode(F.array(F.col("plain"), F.col("plain") + 1)).alias("stream_seq"), "machine", F.col("doc_id").alias("file_no"), "payload")
    return ahead.unionByName(both).select("stream_seq", "machine", F.lit(0).alias("day"), F.lit("full").alias("kind"), "file_no", "payload")


def arrivals(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Events as files, each hour a stream."""
    events = load(spark, sf_dir, "events")
    hour = F.floor(F.unix_micros(F.col("ts").cast("timestamp")) / F.lit(3_600_000_000)).cast("long")
    low = events.agg(F.min(hour)).first()[0] or 0
    text = F.concat(F.concat_ws("|", F.col("user_id"), F.col("event_type"), F.col("props")), F.lit("\n"))
    return events.select((hour - low).cast("int").alias("stream_seq"), F.lit("events").alias("machine"), F.lit(0).alias("day"), F.lit("incr").alias("kind"), F.col("event_id").alias("file_no"), F.encode(text, "UTF-8").alias("payload"))


def assign_store_order(segments: DataFrame, lanes: int) -> DataFrame:
    """Interleaved streams: ``lanes`` at once, segment by segment. (seg_id, store_no)

    Streams are taken in turns of ``lanes``; within a turn the first segments of all its
    streams come first, then the second ones.
    """
    turn = F.floor(F.col("stream_seq") / lanes)
    order = Window.partitionBy(turn).orderBy("seg_no", "stream_seq")
    return segments.select("seg_id", (turn * F.lit(1 << 40) + F.row_number().over(order) - 1).cast("long").alias("store_no"))
