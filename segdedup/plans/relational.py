"""Relational operators around the method, as queries with oracles."""

from __future__ import annotations

from pyspark.sql import Window
from pyspark.sql import functions as F

from segdedup.functions.hashing import containment, jaccard, overlap
from segdedup.plans import catalogue as c
from segdedup.plans import oracles as sql
from segdedup.plans.catalogue import hexed, query
from segdedup.sources import workload
from segdedup.sources.tables import load
from segdedup.streaming.ingest import shared_folder

_P = "JOIN (SELECT DISTINCT stream_seq, machine, day, kind FROM files) p USING (stream_seq)"
_DF = "count(*) AS n, round(sum(len) / greatest(sum(len) FILTER (verdict = 'new'), 1), 6) AS df"


def _df():
    return [F.count("*").alias("n"), F.round(F.sum("len") / F.greatest(F.coalesce(F.sum(F.when(F.col("verdict") == "new", F.col("len"))), F.lit(1)), F.lit(1)), 6).alias("df")]


@query(sql.decided(f"SELECT machine, kind, count(*) AS n, round(sum(len) / greatest(coalesce(sum(len) FILTER (verdict = 'new'), 1), 1), 6) AS df FROM dec {_P} GROUP BY ROLLUP (machine, kind)"))
def rel_rollup_df(spark, d):
    return c._with_snapshot(spark, d, c.decisions(spark, d)).rollup("machine", "kind").agg(*_df())


@query(sql.decided(f"SELECT kind, day, grouping(kind)::INT AS g_kind, grouping(day)::INT AS g_day, count(*) AS n FROM dec {_P} GROUP BY CUBE (kind, day)"))
def rel_cube(spark, d):
    return c._with_snapshot(spark, d, c.decisions(spark, d)).cube("kind", "day").agg(F.grouping("kind").cast("int").alias("g_kind"), F.grouping("day").cast("int").alias("g_day"), F.count("*").alias("n"))


@query(sql.decided(f"SELECT machine, day, count(*) AS n FROM dec {_P} GROUP BY GROUPING SETS ((machine), (day))"))
def rel_grouping_sets(spark, d):
    return c._with_snapshot(spark, d, c.decisions(spark, d)).groupingSets([["machine"], ["day"]], "machine", "day").agg(F.count("*").alias("n"))


@query(sql.decided(f"SELECT machine, count(*) FILTER (verdict = 'new') AS new, count(*) FILTER (verdict = 'self') AS self, count(*) FILTER (verdict = 'champion') AS champion FROM dec {_P} GROUP BY machine"))
def rel_pivot(spark, d):
    rows = c._with_snapshot(spark, d, c.decisions(spark, d))
    return rows.groupBy("machine").pivot("verdict", ["new", "self", "champion"]).count().fillna(0)


@query(sql.decided(f"SELECT machine, what, n FROM (SELECT machine, count(*) FILTER (verdict = 'new') AS new, count(*) FILTER (verdict = 'self') AS self FROM dec {_P} GROUP BY machine) UNPIVOT (n FOR what IN (new, self))"))
def rel_unpivot(spark, d):
    return rel_pivot(spark, d).unpivot(["machine"], ["new", "self"], "what", "n")


@query(sql.query("SELECT i.machine, i.day, max(f.day) AS last_full FROM snapshots_ i LEFT JOIN snapshots_ f ON f.machine = i.machine AND f.kind = 'full' AND f.day < i.day WHERE i.kind = 'incr' GROUP BY i.machine, i.day", sql.DESKTOPS, ", snapshots_ AS (SELECT DISTINCT machine, day, kind FROM files)"))
def rel_asof_full(spark, d):
    """The last full before each incremental, by a frame and not by a join."""
    snaps = workload.snapshots(spark, d).select("machine", "day", "kind")
    before = Window.partitionBy("machine").orderBy("day").rowsBetween(Window.unboundedPreceding, -1)
    return snaps.withColumn("last_full", F.last(F.when(F.col("kind") == "full", F.col("day")), ignorenulls=True).over(before)).where("kind = 'incr'").select("machine", "day", "last_full")


_RANGES = """, fr AS MATERIALIZED (SELECT stream_seq, file_no, upto - n AS a, upto AS b FROM (SELECT stream_seq, file_no, octet_length(encode(payload)) AS n, sum(octet_length(encode(payload))) OVER (PARTITION BY stream_seq ORDER BY file_no) AS upto FROM files))"""


@query(sql.query("SELECT stream_seq, chunk_no, count(*) AS n_files FROM (SELECT c.stream_seq, c.chunk_no FROM chunks c JOIN fr ON fr.stream_seq = c.stream_seq AND fr.a < c.byte_off + c.len AND fr.b > c.byte_off) GROUP BY ALL", sql.byte_chunks("").removeprefix("WITH RECURSIVE").rstrip("\n"), _RANGES))
def rel_interval_chunk_file(spark, d):
    """How many files each chunk touches: ranges meet in cells of 64 KB, so the join stays an equi-join."""
    cell = 65536
    place = Window.partitionBy("stream_seq").orderBy("file_no")
    ranges = workload.natural(spark, d).select("stream_seq", "file_no", F.octet_length("payload").alias("n")).withColumn("b", F.sum("n").over(place)).withColumn("a", F.col("b") - F.col("n")).where("n > 0")
    left = c.byte_chunks(spark, d).select("stream_seq", "chunk_no", "byte_off", (F.col("byte_off") + F.col("len")).alias("e"))
    left = left.withColumn("cell", F.explode(F.sequence(F.floor(F.col("byte_off") / cell), F.floor((F.col("e") - 1) / cell))))
    right = ranges.withColumn("cell", F.explode(F.sequence(F.floor(F.col("a") / cell), F.floor((F.col("b") - 1) / cell))))
    met = left.join(right, ["stream_seq", "cell"]).where((F.col("a") < F.col("e")) & (F.col("b") > F.col("byte_off")))
    return met.select("stream_seq", "chunk_no", "file_no").distinct().groupBy("stream_seq", "chunk_no").agg(F.count("*").alias("n_files"))


@query(sql.lines("SELECT count(*) AS n, sum(len)::BIGINT AS bytes FROM ch a WHERE stream_seq >= 20 AND EXISTS (SELECT 1 FROM ch b WHERE b.h = a.h AND b.stream_seq < 20)"))
def rel_semi(spark, d):
    rows = c.lines(spark, d)
    return rows.where("stream_seq >= 20").join(rows.where("stream_seq < 20").select("hash"), "hash", "left_semi").agg(F.count("*").alias("n"), F.sum("len").alias("bytes"))


@query(sql.lines("SELECT count(*) AS n, sum(len)::BIGINT AS bytes FROM ch a WHERE stream_seq >= 20 AND NOT EXISTS (SELECT 1 FROM ch b WHERE b.h = a.h AND b.stream_seq < 20)"))
def rel_anti(spark, d):
    rows = c.lines(spark, d)
    return rows.where("stream_seq >= 20").join(rows.where("stream_seq < 20").select("hash"), "hash", "left_anti").agg(F.count("*").alias("n"), F.sum("len").alias("bytes"))


@query(sql.decided("SELECT coalesce(a.verdict, 'none') AS greedy, coalesce(b.verdict, 'none') AS self_only, count(*) AS n FROM dec a FULL OUTER JOIN (SELECT seg_id, pos, CASE WHEN row_number() OVER (PARTITION BY seg_id, h ORDER BY pos) > 1 THEN 'self' ELSE 'new' END AS verdict FROM sc) b ON a.seg_id = b.seg_id AND a.pos = b.pos GROUP BY ALL"))
def rel_full_outer(spark, d):
    """Verdicts with three champions against those without any."""
    from segdedup.operators.dedupe import mark_self

    a = c.decisions(spark, d).select("seg_id", "pos", F.col("verdict").alias("greedy"))
    b = mark_self(c.seg_chunks(spark, d)).select("seg_id", "pos", F.when(F.col("again"), "self").otherwise("new").alias("self_only"))
    return a.join(b, ["seg_id", "pos"], "full_outer").groupBy(F.coalesce("greedy", F.lit("none")).alias("greedy"), F.coalesce("self_only", F.lit("none")).alias("self_only")).agg(F.count("*").alias("n"))


@query(sql.segmented("SELECT g.bits, g.most, count(*) AS n_segments FROM (SELECT DISTINCT seg_id FROM sc), (SELECT unnest([1, 2, 3]) AS bits) b, (SELECT b2.bits, m.most FROM (SELECT unnest([1, 2, 3]) AS bits) b2, (SELECT unnest([1, 5, 10]) AS most) m) g WHERE b.bits = g.bits GROUP BY ALL"))
def rel_cross_grid(spark, d):
    """A parameter grid of nine rows with all segments."""
    grid = spark.createDataFrame([(b, m) for b in (1, 2, 3) for m in (1, 5, 10)], "bits int, most int")
    return c.seg_chunks(spark, d).select("seg_id").distinct().crossJoin(F.broadcast(grid)).groupBy("bits", "most").agg(F.count("*").alias("n_segments"))


def _hash_sets(kind):
    return f"SELECT h FROM ch JOIN (SELECT DISTINCT stream_seq, kind FROM files) USING (stream_seq) WHERE kind = '{kind}'"


def _sets(spark, d):
    rows = c._with_snapshot(spark, d, c.lines(spark, d))
    return rows.where("kind = 'full'").select("hash"), rows.where("kind = 'incr'").select("hash")


@query(sql.lines(f"SELECT h AS hash FROM ({_hash_sets('full')} INTERSECT {_hash_sets('incr')})"))
def rel_set_intersect(spark, d):
    full, incr = _sets(spark, d)
    return full.intersect(incr).select(hexed())


@query(sql.lines(f"SELECT h AS hash FROM ({_hash_sets('incr')} EXCEPT {_hash_sets('full')})"))
def rel_set_except(spark, d):
    full, incr = _sets(spark, d)
    return incr.subtract(full).select(hexed())


@query(sql.lines(f"SELECT count(*) AS n FROM ({_hash_sets('incr')} EXCEPT ALL {_hash_sets('full')})"))
def rel_set_except_all(spark, d):
    full, incr = _sets(spark, d)
    return incr.exceptAll(full).agg(F.count("*").alias("n"))


@query(sql.lines(f"SELECT count(*) AS n FROM ({_hash_sets('incr')} UNION {_hash_sets('full')})"))
def rel_set_union(spark, d):
    full, incr = _sets(spark, d)
    return incr.union(full).distinct().agg(F.count("*").alias("n"))


@query(sql.segmented("""SELECT stream_seq, seg_no, bytes, sum(bytes) OVER w::BIGINT AS running, lag(bytes) OVER w AS before, lead(bytes) OVER w AS after, first_value(bytes) OVER w AS first_bytes,
ntile(4) OVER w AS quarter, dense_rank() OVER (PARTITION BY stream_seq ORDER BY bytes DESC) AS by_size FROM (SELECT stream_seq, seg_no, sum(len)::BIGINT AS bytes FROM sc GROUP BY ALL) WINDOW w AS (PARTITION BY stream_seq ORDER BY seg_no)""".replace("sum(bytes) OVER w::BIGINT", "(sum(bytes) OVER w)::BIGINT")))  # fmt: skip
def rel_window_frames(spark, d):
    per = c.seg_chunks(spark, d).groupBy("stream_seq", "seg_no").agg(F.sum("len").alias("bytes"))
    w = Window.partitionBy("stream_seq").orderBy("seg_no")
    return per.select(
        "stream_seq", "seg_no", "bytes", F.sum("bytes").over(w).alias("running"), F.lag("bytes").over(w).alias("before"), F.lead("bytes").over(w).alias("after"), F.first_value("bytes").over(w).alias("first_bytes"),
        F.ntile(4).over(w).alias("quarter"), F.dense_rank().over(Window.partitionBy("stream_seq").orderBy(F.desc("bytes"))).alias("by_size"),
    )


@query(sql.query("SELECT machine, day, n, (sum(n) OVER (PARTITION BY machine ORDER BY day RANGE BETWEEN 4 PRECEDING AND CURRENT ROW))::BIGINT AS five_days FROM (SELECT machine, day, count(*) AS n FROM files GROUP BY ALL)", sql.DESKTOPS))
def rel_range_frame(spark, d):
    per = c.files(spark, d).groupBy("machine", "day").agg(F.count("*").alias("n"))
    return per.withColumn("five_days", F.sum("n").over(Window.partitionBy("machine").orderBy("day").rangeBetween(-4, 0)))


@query(sql.decided(f"SELECT machine, sum(len) FILTER (verdict <> 'new')::BIGINT AS removed FROM dec {_P} GROUP BY machine ORDER BY removed DESC, machine LIMIT 5"))
def rel_topk(spark, d):
    rows = c._with_snapshot(spark, d, c.decisions(spark, d))
    return rows.where("verdict <> 'new'").groupBy("machine").agg(F.sum("len").alias("removed")).orderBy(F.desc("removed"), "machine").limit(5)


@query("SELECT n_name, count(*) AS n FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey WHERE r_name LIKE 'A%' AND EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey AND o_totalprice > 100000) GROUP BY n_name")
def rel_exists(spark, d):
    for name in ("customer", "nation", "region", "orders"):
        load(spark, d, name).createOrReplaceTempView(f"t_{name}")
    return spark.sql("SELECT n_name, count(*) AS n FROM t_customer JOIN t_nation ON c_nationkey = n_nationkey JOIN t_region ON n_regionkey = r_regionkey WHERE r_name LIKE 'A%' AND EXISTS (SELECT 1 FROM t_orders WHERE o_custkey = c_custkey AND o_totalprice > 100000) GROUP BY n_name")


@query(sql.lines("SELECT stream_seq, count(DISTINCT h) AS n, round(count(DISTINCT h) / (SELECT count(DISTINCT h) FROM ch), 6) AS share FROM ch GROUP BY stream_seq"))
def rel_scalar_subquery(spark, d):
    c.lines(spark, d).createOrReplaceTempView("t_lines")
    return spark.sql("SELECT stream_seq, count(DISTINCT hash) AS n, round(count(DISTINCT hash) / (SELECT count(DISTINCT hash) FROM t_lines), 6) AS share FROM t_lines GROUP BY stream_seq")


@query(sql.segmented("""SELECT a.seg_id, len(list_intersect(a.s, b.s)) AS common, round(len(list_intersect(a.s, b.s)) / len(list_distinct(list_concat(a.s, b.s))), 6) AS jaccard, round(len(list_intersect(a.s, b.s)) / len(a.s), 6) AS containment
FROM (SELECT seg_id, list(DISTINCT h) AS s FROM sc GROUP BY seg_id) a JOIN (SELECT seg_id, list(DISTINCT h) AS s FROM sc GROUP BY seg_id) b ON b.seg_id = a.seg_id - 20 * 4294967296"""))  # fmt: skip
def rel_array_funcs(spark, d):
    """Similarity of each segment to the one of the same number 20 streams earlier."""
    from segdedup.operators.segmentation import STREAM_STRIDE

    sets = c.seg_chunks(spark, d).groupBy("seg_id").agg(F.collect_set("hash").alias("s"))
    other = sets.select((F.col("seg_id") + F.lit(20) * F.lit(STREAM_STRIDE)).alias("seg_id"), F.col("s").alias("t"))
    return sets.join(other, "seg_id").select("seg_id", overlap(F.col("s"), F.col("t")).cast("long").alias("common"), F.round(jaccard(F.col("s"), F.col("t")), 6).alias("jaccard"), F.round(containment(F.col("s"), F.col("t")), 6).alias("containment"))


@query(sql.decided("SELECT seg_id, string_agg(verdict || '=' || n, ',' ORDER BY verdict) AS counts FROM (SELECT seg_id, verdict, count(*) AS n FROM dec GROUP BY ALL) WHERE n > 1 GROUP BY seg_id"))
def rel_map_funcs(spark, d):
    per = c.decisions(spark, d).groupBy("seg_id", "verdict").agg(F.count("*").alias("n")).groupBy("seg_id").agg(F.map_from_entries(F.collect_list(F.struct("verdict", "n"))).alias("m"))
    many = per.select("seg_id", F.map_filter("m", lambda _, n: n > 1).alias("m")).where(F.size("m") > 0)
    return many.select("seg_id", F.array_join(F.transform(F.array_sort(F.map_keys("m")), lambda k: F.concat(k, F.lit("="), F.element_at("m", k).cast("string"))), ",").alias("counts"))


@query("SELECT event_type, count(*) AS n, sum(CAST(json_extract(props, '$.k') AS BIGINT))::BIGINT AS total FROM events GROUP BY event_type")
def rel_json_events(spark, d):
    events = load(spark, d, "events").withColumn("k", F.from_json("props", "k long")["k"])
    return events.groupBy("event_type").agg(F.count("*").alias("n"), F.sum("k").alias("total"))


@query("SELECT strftime(date_trunc('month', o_orderdate), '%Y-%m') AS month, count(*) AS n, max(date_diff('day', o_orderdate, date_trunc('month', o_orderdate) + INTERVAL 1 MONTH))::BIGINT AS most_left FROM orders GROUP BY 1")
def rel_date_funcs(spark, d):
    month = F.date_trunc("month", "o_orderdate")
    return load(spark, d, "orders").groupBy(F.date_format(month, "yyyy-MM").alias("month")).agg(F.count("*").alias("n"), F.max(F.datediff(F.add_months(F.to_date(month), 1), F.to_date("o_orderdate"))).cast("long").alias("most_left"))


@query("SELECT doc_id, octet_length(encode(text)) AS octets, length(text) AS chars, left(text, 5) AS head, lpad(right(text, 3), 6, '*') AS tail, md5(text) AS digest FROM documents")
def rel_string_funcs(spark, d):
    return load(spark, d, "documents").select("doc_id", F.octet_length("text").cast("long").alias("octets"), F.length("text").cast("long").alias("chars"), F.left("text", F.lit(5)).alias("head"), F.lpad(F.right("text", F.lit(3)), 6, "*").alias("tail"), F.md5(F.encode("text", "UTF-8")).alias("digest"))


@query()
def rel_approx_distinct(spark, d):
    rows = c.lines(spark, d)
    return rows.agg(F.approx_count_distinct("hash", 0.02).alias("approximate"), F.count_distinct("hash").alias("exact"), F.hll_sketch_estimate(F.hll_sketch_agg("hash", 12)).alias("sketch"))


@query()
def rel_table_sample(spark, d):
    """Random samples of two fulls share far fewer hashes than hash samples of the same rate."""
    rows = c.seg_chunks(spark, d)
    a, b = rows.where("stream_seq < 20"), rows.where("stream_seq >= 20")
    random = a.sample(0.25, 1).select("hash").intersect(b.sample(0.25, 2).select("hash")).agg(F.count("*").alias("random_common"))
    from segdedup.functions.hashing import is_hook

    hashed = a.where(is_hook(F.col("hash"), 2)).select("hash").intersect(b.where(is_hook(F.col("hash"), 2)).select("hash")).agg(F.count("*").alias("hashed_common"))
    return random.crossJoin(hashed)


@query("SELECT count(*) AS n FROM documents a WHERE a.lang IS NOT DISTINCT FROM 'fr' AND a.n_chars BETWEEN 500 AND 2000 AND a.source IN ('src1', 'src2', 'src3')")
def rel_predicates(spark, d):
    docs = load(spark, d, "documents")
    return docs.where(F.col("lang").eqNullSafe("fr") & F.col("n_chars").between(500, 2000) & F.col("source").isin("src1", "src2", "src3")).agg(F.count("*").alias("n"))


@query("SELECT l.quality, d.lang, count(*) AS n, round(avg(octet_length(encode(d.text))), 6) AS mean_octets FROM labels l JOIN documents d USING (doc_id) GROUP BY ALL")
def rel_labels_report(spark, d):
    rows = load(spark, d, "labels").join(load(spark, d, "documents"), "doc_id")
    return rows.groupBy("quality", "lang").agg(F.count("*").alias("n"), F.round(F.avg(F.octet_length("text")), 6).alias("mean_octets"))


@query("SELECT a.n_nationkey AS low, count(*) AS n FROM nation a JOIN nation b ON a.n_nationkey < b.n_nationkey AND a.n_regionkey >= b.n_regionkey GROUP BY 1")
def rel_theta(spark, d):
    """A join on inequalities alone; one side has the 25 rows of nation."""
    a, b = load(spark, d, "nation").select("n_nationkey", "n_regionkey"), load(spark, d, "nation").select(F.col("n_nationkey").alias("key"), F.col("n_regionkey").alias("region"))
    return a.join(F.broadcast(b), (F.col("n_nationkey") < F.col("key")) & (F.col("n_regionkey") >= F.col("region"))).groupBy(F.col("n_nationkey").alias("low")).agg(F.count("*").alias("n"))


def _weeks(table, week):
    """Weekly fulls of every quarter that has orders, and the orders of the week that each begins."""
    return f"""WITH RECURSIVE placed AS (SELECT CAST(o_orderdate AS DATE) AS day, CAST(date_trunc('quarter', o_orderdate) AS DATE) AS quarter FROM {table} WHERE o_orderdate IS NOT NULL),
fulls(quarter, week, day) AS (SELECT DISTINCT quarter, 0, quarter FROM placed
  UNION ALL SELECT quarter, week + 1, CAST(day + INTERVAL '7' DAY AS DATE) FROM fulls WHERE day + INTERVAL '7' DAY < quarter + INTERVAL '3' MONTH),
counted AS (SELECT quarter, {week} AS week, count(*) AS n FROM placed GROUP BY 1, 2)
SELECT CAST(f.quarter AS VARCHAR(10)) AS quarter, f.week, CAST(f.day AS VARCHAR(10)) AS day, coalesce(c.n, 0) AS n FROM fulls f LEFT JOIN counted c ON c.quarter = f.quarter AND c.week = f.week"""


@query(_weeks("orders", "(day - quarter) // 7"))
def rel_recursive(spark, d):
    """The days of the weekly fulls of each quarter of the orders, by recursion."""
    load(spark, d, "orders").createOrReplaceTempView("t_orders")
    return spark.sql(_weeks("t_orders", "datediff(day, quarter) DIV 7"))


@query("SELECT f.name AS format, count(*) AS n, sum(o.o_orderkey)::BIGINT AS keys FROM orders o, (VALUES ('csv'), ('json'), ('orc'), ('parquet'), ('text')) f(name) GROUP BY f.name")
def source_formats(spark, d):
    """The orders written and read again in each file format."""
    rows, out = load(spark, d, "orders").select("o_orderkey", "o_orderpriority"), None
    for name in ("csv", "json", "orc", "parquet", "text"):
        folder = shared_folder(spark, f"orders-{name}")
        if name == "text":
            rows.select(F.concat_ws("|", "o_orderkey", "o_orderpriority").alias("value")).write.text(folder)
            back = spark.read.text(folder).select(F.split("value", "[|]")[0].cast("long").alias("o_orderkey"))
        else:
            rows.write.format(name).save(folder)
            back = spark.read.format(name).schema(rows.schema).load(folder)
        one = back.agg(F.lit(name).alias("format"), F.count("*").alias("n"), F.sum("o_orderkey").alias("keys"))
        out = one if out is None else out.unionByName(one)
    return out
