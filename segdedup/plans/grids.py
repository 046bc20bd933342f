"""The experiments as registered queries."""

from __future__ import annotations

from pyspark.sql import Window
from pyspark.sql import functions as F

from segdedup.operators import baselines, chunking, cost_model, dedupe, metrics, near_best, segmentation, store
from segdedup.operators.champions import choose_champions_rounds
from segdedup.operators.hooks import lookup_asof, segment_hooks
from segdedup.plans import catalogue as c
from segdedup.plans import experiments
from segdedup.plans import oracles as sql
from segdedup.plans.catalogue import query
from segdedup.sources import workload
from segdedup.sources.tables import checkpointed, freed, kept, settled
from segdedup.spec import CutSpec, RunConfig

MEANS = (8, 16, 32, 64, 128)


def server_lines(spark, d):
    return kept(spark, ("server", d), lambda: chunking.line_chunks(workload.server(spark, d)))


def cut(spark, d, mean, source=c.lines):
    if mean == 32 and source is c.lines:
        return c.seg_chunks(spark, d)
    return kept(spark, ("cut", d, mean, source.__name__), lambda: segmentation.segment_variable(source(spark, d), CutSpec.from_mean(mean)))


def union(frames):
    out = None
    for f in frames:
        out = f if out is None else out.unionByName(f)
    return out


# ----------------------------------------------------------------- locality: near-best choice


def _locality(seg, mean, most=10):
    """(m, kept, dup_left_pct, segment_mean): worked out at once, so that what one size shuffled can go before the next."""
    shared = near_best.shared_chunks(seg).persist()
    total, unique, own = near_best.totals(shared)
    added = settled(near_best.near_best(shared, most).groupBy("rank").agg(F.sum("n").alias("n")))
    shared.unpersist()
    return metrics.dup_left_by_m(added, own, total, unique, most).withColumn("segment_mean", F.lit(mean))


def _localities(source, means, most=10):
    return union(_locality(segmentation.segment_variable(source, CutSpec.from_mean(mean)), mean, most) for mean in means)


_GREEDY_M = """SELECT 32 AS segment_mean, g.m, count(*) FILTER (coalesce(r, 9) > g.m) AS kept,
  round(100.0 * (count(*) FILTER (coalesce(r, 9) > g.m) - (SELECT count(DISTINCT h) FROM sc)) / ((SELECT count(*) FROM sc) - (SELECT count(DISTINCT h) FROM sc)), 6) AS dup_left_pct
FROM (SELECT o.seg_id, o.h, min(x.rank) AS r FROM (SELECT DISTINCT seg_id, h FROM sc) o
  LEFT JOIN (SELECT ch_.seg_id, ch_.rank, l.h FROM champ ch_ JOIN (SELECT DISTINCT seg_id AS m, h FROM sc) l ON l.m = ch_.m) x ON x.seg_id = o.seg_id AND x.h = o.h
  GROUP BY o.seg_id, o.h), (SELECT unnest(range(0, 4)) AS m) g GROUP BY g.m"""


@query(sql.nearest("SELECT * FROM near", MEANS))
def exp_locality_desktops(spark, d):
    """Duplicates left by the near-best choice of M earlier segments, five segment sizes."""
    return _localities(c.lines(spark, d), MEANS)


@query(sql.segmented(_GREEDY_M, c._ORACLE_GREEDY, c._weighted_rounds(3)))
def exp_locality_m3(spark, d):
    return _locality(c.cut_once(spark, d), 32, 3)


@query()
def exp_locality_server(spark, d):
    return _localities(server_lines(spark, d), MEANS)


# ----------------------------------------------------------------- sampled choice


def _grid(spark, d, means=(32,), bits=(1, 2, 3, 4), caps=(1,), most=10, show=(10,), source=c.lines):
    return union(experiments.run_grid(cut(spark, d, mean, source), list(bits), list(caps), most, list(show)).withColumn("segment_mean", F.lit(mean)) for mean in means)


_GRID_SQL = """SELECT {bits} AS bits, g.m, count(*) FILTER (coalesce(r, 9) > g.m) AS kept_chunks, sum(len) FILTER (coalesce(r, 9) > g.m)::BIGINT AS kept_bytes,
  (SELECT count(*) FROM champ WHERE rank <= g.m) AS n_loads
FROM (SELECT o.seg_id, o.h, o.len, min(x.rank) AS r FROM (SELECT seg_id, h, min(len) AS len FROM sc GROUP BY ALL) o
  LEFT JOIN (SELECT ch_.seg_id, ch_.rank, l.h FROM champ ch_ JOIN (SELECT DISTINCT seg_id AS m, h FROM sc) l ON l.m = ch_.m) x ON x.seg_id = o.seg_id AND x.h = o.h
  GROUP BY o.seg_id, o.h, o.len), (SELECT unnest(range(0, 4)) AS m) g GROUP BY g.m"""


@query(" UNION ALL ".join(f"SELECT * FROM ({sql.chosen(_GRID_SQL.format(bits=b), bits=b)})" for b in (1, 2, 3)))
def exp_rate_by_m(spark, d):
    """Kept chunks by sampling rate and number of champions."""
    return _grid(spark, d, bits=(1, 2, 3), most=3, show=(0, 1, 2, 3)).select("bits", "m", "kept_chunks", "kept_bytes", "n_loads")


_SAMPLED = sql.grid("SELECT bits, m, dup_left_pct FROM res", (32,), show=(0, 1, 2, 5, 10))
_NEAR = sql.nearest("SELECT m, dup_left_pct FROM near")


@query(f"SELECT '1/' || (1 << bits)::VARCHAR AS choice, m, dup_left_pct FROM ({_SAMPLED}) UNION ALL SELECT 'near-best', m, dup_left_pct FROM ({_NEAR}) WHERE m IN (0, 1, 2, 5, 10)")
def exp_dup_left_by_m(spark, d):
    sampled = _grid(spark, d, show=(0, 1, 2, 5, 10)).select(F.concat(F.lit("1/"), F.pow(F.lit(2), F.col("bits")).cast("int").cast("string")).alias("choice"), "m", "dup_left_pct")
    best = _locality(cut(spark, d, 32), 32).where(F.col("m").isin(0, 1, 2, 5, 10)).select(F.lit("near-best").alias("choice"), "m", "dup_left_pct")
    return sampled.unionByName(best)


def _df(frame):
    return frame.select("segment_mean", "bits", "df", "exact_df", F.round(F.col("df") / F.col("exact_df"), 6).alias("of_exact"))


@query(sql.grid("SELECT segment_mean, bits, df, exact_df, round(df / exact_df, 6) AS of_exact FROM res"))
def exp_df_desktops(spark, d):
    return _df(_grid(spark, d, (16, 32, 64)))


@query()
def exp_df_server(spark, d):
    """Size after size: no other query reads these segments, so they are not kept."""
    rows = []
    for mean in (16, 32, 64):
        seg = segmentation.segment_variable(server_lines(spark, d), CutSpec.from_mean(mean)).persist()
        rows.append(experiments.run_grid(seg, [1, 2, 3, 4], [1], 10, [10]).withColumn("segment_mean", F.lit(mean)))
        seg.unpersist()
        freed(spark)
    return _df(union(rows))


@query(sql.grid("SELECT segment_mean, bits, hooks_per_segment, df FROM res"))
def exp_df_by_hooks(spark, d):
    """Dedup factor by hooks per segment: sizes and rates of one product lie close together."""
    return _grid(spark, d, (16, 32, 64)).select("segment_mean", "bits", "hooks_per_segment", "df")


_METHOD = "SELECT '{}' AS method, bits, n_segments, df, dup_left_pct FROM res"


@query(f"SELECT * FROM ({sql.grid(_METHOD.format('fixed'), (32,), (1, 2, 3), cut=sql.FIXED)}) UNION ALL SELECT * FROM ({sql.grid(_METHOD.format('variable'), (32,), (1, 2, 3))})")
def exp_fixed_vs_variable(spark, d):
    fixed = kept(spark, ("fixed", d), lambda: segmentation.segment_fixed(c.lines(spark, d), 8192))
    rows = [experiments.run_grid(seg, [1, 2, 3], [1], 10, [10]).select(F.lit(method).alias("method"), "bits", "n_segments", "df", "dup_left_pct") for method, seg in (("fixed", fixed), ("variable", cut(spark, d, 32)))]
    return union(rows)


@query()
def exp_ram_model(spark, d):
    """RAM per 100 TB by dedup factor: the sampled index at three segment sizes and five rates, a Bloom filter at four chunk sizes."""
    hooks_ = _grid(spark, d, (16, 32, 64), bits=(1, 2, 3, 4, 5)).select(F.concat(F.lit("hooks 1/"), F.pow(F.lit(2), F.col("bits")).cast("int").cast("string"), F.lit(", segments of "), F.col("segment_mean").cast("string")).alias("scheme"), F.round(F.lit(cost_model.hook_index_ram(4096, 1) / cost_model.GIB) / F.pow(F.lit(2.0), F.col("bits") + 4), 6).alias("ram_gib"), "df")
    bloom = [baselines.exact_dedup(c.byte_chunks(spark, d, CutSpec.from_mean(mean))).select(F.lit(f"bloom {mean * 32} B").alias("scheme"), F.lit(round(cost_model.bloom_ram(mean * 32) / cost_model.GIB, 6)).alias("ram_gib"), F.col("exact_df").alias("df")) for mean in (128, 256, 512, 1024)]
    return union([hooks_, *bloom])


@query(sql.grid("SELECT segment_mean, bits, n_loads, loads_per_segment FROM res"))
def exp_loads_per_segment(spark, d):
    return _grid(spark, d, (16, 32, 64)).select("segment_mean", "bits", "n_loads", "loads_per_segment")


@query(sql.grid("SELECT segment_mean, bits, loads_per_mb, round(1 / (loads_per_mb * 0.02), 6) AS mb_s_bound FROM res"))
def exp_loads_per_mb(spark, d):
    grid = _grid(spark, d, (16, 32, 64))
    return grid.select("segment_mean", "bits", "loads_per_mb", F.round(1 / (F.col("loads_per_mb") * cost_model.CHAMPION_SEEK_S), 6).alias("mb_s_bound"))


@query(sql.grid("SELECT cap, m, round(100 - dup_left_pct, 6) AS removed_pct FROM res", (32,), (2,), (1, 2, 4, 8, None), show=(1, 2, 5, 10)))
def exp_ids_per_hook(spark, d):
    """Duplicates removed by manifest ids per hook and champions; cap 0: no cap."""
    grid = _grid(spark, d, bits=(2,), caps=(1, 2, 4, 8, None), show=(1, 2, 5, 10))
    return grid.select("cap", "m", F.round(100 - F.col("dup_left_pct"), 6).alias("removed_pct"))


@query()
def exp_manifest_cache(spark, d):
    """Champions of the segment before still in memory: loads and dedup factor without and with."""
    seg = cut(spark, d, 32)
    own = segment_hooks(seg, 2)
    candidates = checkpointed(lookup_asof(own, 1))
    rows = []
    for carry in (False, True):
        chosen = checkpointed(choose_champions_rounds(candidates, 10, carry, own))
        stats = metrics.run_stats(dedupe.mark_against(seg, chosen), chosen)
        rows.append(stats.select(F.lit(carry).alias("cached"), "n_loads", "df", "dup_left_pct"))
    return union(rows)


@query(c._mean_sql(64))
def exp_chunk_size_64(spark, d):
    return baselines.exact_dedup(c.byte_chunks(spark, d)).select(F.lit(64).alias("chunk_mean"), "n_chunks", "n_unique", "exact_df")


@query()
def exp_chunk_size(spark, d):
    """Exact dedup factor of the desktops by mean chunk size."""
    rows = []
    for mean in (128, 256, 512):
        chunks = chunking.cdc_chunk(c.files(spark, d), CutSpec.from_mean(mean))
        rows.append(baselines.exact_dedup(chunks).select(F.lit(mean).alias("chunk_mean"), "exact_df"))
    return union(rows)


@query()
def exp_change_schedules(spark, d):
    """Daily fulls of web pages under two change schedules."""
    rows = []
    for mode in ("all", "some"):
        chunks = checkpointed(chunking.cdc_chunk(workload.fileserver(spark, d, mode=mode), CutSpec.from_mean(128)))
        result = experiments.run(chunks, RunConfig(segments=CutSpec.from_mean(64), bits=2))
        rows.append(result.stats.select(F.lit(mode).alias("schedule"), "df", "exact_df", "loads_per_segment"))
    return union(rows)


@query()
def exp_locality_degradation(spark, d):
    """Good and poor chunk locality: the paged index loses I/O, the sampled one duplicates."""
    rows = []
    ordered = c.lines(spark, d)
    place = F.row_number().over(Window.partitionBy("stream_seq").orderBy(workload.dice(F.col("stream_seq"), ":", F.col("chunk_no")), "chunk_no"))
    shuffled = ordered.withColumn("chunk_no", (place - 1).cast("long"))
    mb = ordered.agg(F.sum("len")).first()[0] / cost_model.MIB
    for name, chunks in (("good", ordered), ("poor", shuffled)):
        chunks = chunks.persist()
        paged = c._paged(spark, d, chunks)
        exact = baselines.exact_dedup(chunks).select("exact_df")
        rows.append(settled(paged.crossJoin(exact).select(F.lit("paged").alias("scheme"), F.lit(name).alias("locality"), F.round(F.col("n_index_lookups") / mb, 6).alias("io_per_mb"), F.col("exact_df").alias("df"))))
        result = experiments.run(chunks, RunConfig(segments=CutSpec.from_mean(32), bits=1, max_champions=3))
        rows.append(settled(result.stats.select(F.lit("sampled").alias("scheme"), F.lit(name).alias("locality"), F.col("loads_per_mb").alias("io_per_mb"), "df")))
        result.release()
        chunks.unpersist()
    return union(rows)


_SCHEDULE = "SELECT '{}' AS schedule, df, exact_df, loads_per_segment FROM res"


@query(f"SELECT * FROM ({sql.grid(_SCHEDULE.format('mixed'), (32,), (2,))}) UNION ALL SELECT * FROM ({sql.grid(_SCHEDULE.format('fulls'), (32,), (2,), desktops=sql.ONLY_FULLS)})")
def exp_schedule_mix(spark, d):
    """Weekly fulls with daily incrementals, or only fulls, over the same weeks."""
    rows = []
    for name, full in (("mixed", False), ("fulls", True)):
        chunks = c.lines(spark, d) if not full else chunking.line_chunks(workload.desktops(spark, d, workload.Schedule(full_daily=True)))
        result = experiments.run(chunks, RunConfig(segments=CutSpec.from_mean(32), bits=2))
        rows.append(settled(result.stats.select(F.lit(name).alias("schedule"), "df", "exact_df", "loads_per_segment")))
        result.release()
    return union(rows)


@query(sql.decided("""SELECT kind, round(sum(dup) / sum(n), 6) AS dup_share, round(coalesce(sum(loads), 0) / sum(segs), 6) AS loads_per_segment
FROM (SELECT stream_seq, count(*) AS n, count(*) FILTER (verdict <> 'new') AS dup, count(DISTINCT seg_id) AS segs FROM dec GROUP BY stream_seq) a
LEFT JOIN (SELECT seg_id // 4294967296 AS stream_seq, count(*) AS loads FROM champ GROUP BY 1) b USING (stream_seq)
JOIN (SELECT DISTINCT stream_seq, kind FROM files) p USING (stream_seq) GROUP BY kind"""))
def exp_kinds(spark, d):
    """Champions needed and duplicates of fulls and incrementals."""
    per = c.decisions(spark, d).groupBy("stream_seq").agg(F.count("*").alias("n"), F.sum((F.col("verdict") != "new").cast("long")).alias("dup"))
    loads = c.chosen(spark, d).groupBy(F.floor(F.col("seg_id") / segmentation.STREAM_STRIDE).cast("int").alias("stream_seq")).agg(F.count("*").alias("loads"))
    segs = c.seg_chunks(spark, d).groupBy("stream_seq").agg(F.count_distinct("seg_id").alias("segs"))
    rows = c._with_snapshot(spark, d, per.join(segs, "stream_seq").join(loads, "stream_seq", "left"))
    return rows.groupBy("kind").agg(F.round(F.sum("dup") / F.sum("n"), 6).alias("dup_share"), F.round(F.coalesce(F.sum("loads"), F.lit(0)) / F.sum("segs"), 6).alias("loads_per_segment"))


@query(c.ORACLES["wire_cost"])
def exp_wire_cost(spark, d):
    return dedupe.wire_cost(c.decisions(spark, d))


@query()
def exp_wire_cost_packed(spark, d):
    """Bytes of a client that sends chunks as they are, and of one that compresses each by itself."""
    chunks = checkpointed(chunking.cdc_chunk(workload.natural(spark, d), CutSpec.from_mean(256), with_payload=True))
    verdicts = experiments.run(chunks.drop("payload"), RunConfig(segments=c.SPEC, bits=c.BITS, max_champions=c.MOST)).decisions
    return union([dedupe.wire_cost(verdicts, packed=p).withColumn("packed", F.lit(p is not None)) for p in (None, store.packed_lengths(chunks))])


@query()
def exp_control(spark, d):
    """Vectors as bytes: nothing to remove, so factors are about one."""
    chunks = chunking.cdc_chunk(workload.control(spark, d), CutSpec.from_mean(128))
    return experiments.run(chunks, RunConfig(segments=CutSpec.from_mean(32), bits=1, max_champions=3)).stats.select("n_chunks", "n_unique", "df", "exact_df", "n_loads")


@query(sql.segmented("SELECT seg_id, (stream_seq // 4) * 1099511627776 + row_number() OVER (PARTITION BY stream_seq // 4 ORDER BY seg_no, stream_seq) - 1 AS store_no FROM (SELECT DISTINCT seg_id, stream_seq, seg_no FROM sc)"))
def store_order_lanes(spark, d):
    """Segments of four interleaved streams in the order they are stored."""
    return workload.assign_store_order(segmentation.segments(c.seg_chunks(spark, d)), 4)


@query(f"SELECT s.bits, s.m, round(s.dup_left_pct - n.dup_left_pct, 6) AS loss_pct FROM ({_SAMPLED}) s JOIN ({_NEAR}) n USING (m) WHERE m > 0")
def exp_finding_loss(spark, d):
    """Duplicates left by the sampled choice beyond the near-best one, at equal M."""
    sampled = _grid(spark, d, show=(1, 2, 5, 10)).select("bits", "m", F.col("dup_left_pct").alias("sampled"))
    best = _locality(cut(spark, d, 32), 32).select("m", F.col("dup_left_pct").alias("best"))
    return sampled.join(best, "m").select("bits", "m", F.round(F.col("sampled") - F.col("best"), 6).alias("loss_pct"))


@query()
def exp_factor_with_compression(spark, d):
    """Dedup factor times the factor of compressing the chunks that are kept, some at a time."""
    chunks = checkpointed(chunking.cdc_chunk(workload.natural(spark, d), CutSpec.from_mean(256), with_payload=True))
    exact = baselines.exact_dedup(chunks).select("exact_df")
    first = checkpointed(chunks.groupBy("hash").agg(F.min(F.struct("stream_seq", "chunk_no", "payload")).alias("c")).select("c.*"))
    rows = [store.compression_factor(first, group=n).crossJoin(exact).select(F.lit(n).alias("chunks_at_once"), "exact_df", F.col("factor").alias("compression"), F.round(F.col("exact_df") * F.col("factor"), 6).alias("total")) for n in (1, 32)]
    return union(rows)
