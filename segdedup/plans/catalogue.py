"""Every registered query with its oracle, on the given tables."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from segdedup.functions.hashing import is_hook, leading_zeros
from segdedup.operators import baselines, champions, chunking, cost_model, dedupe, hooks, metrics, near_best, segmentation, store
from segdedup.plans import experiments
from segdedup.plans import oracles as sql
from segdedup.sources import workload
from segdedup.sources.tables import checkpointed, dropping, freed, kept, load, removed, written
from segdedup.spec import CutSpec, RunConfig

QUERIES: dict = {}
ORACLES: dict[str, str] = {}
#: Segments of 32 lines on average; every second hash is a hook: the tiny profile on lines.
SPEC, BITS, CAP, MOST = CutSpec.from_mean(32), 1, 1, 3


def query(oracle: str | None = None, name: str | None = None):
    def register(function):
        key = name or function.__name__
        QUERIES[key] = function
        if oracle is not None:
            ORACLES[key] = oracle
        return function

    return register


def hexed(column: str = "hash") -> F.Column:
    return F.lower(F.hex(column)).alias(column)


# ----------------------------------------------------------------- shared inputs


def files(spark: SparkSession, d: str) -> DataFrame:
    """Worked out anew by each reader: texts times snapshots are too many to keep."""
    return workload.desktops(spark, d)


def lines(spark: SparkSession, d: str) -> DataFrame:
    return kept(spark, ("lines", d), lambda: chunking.line_chunks(files(spark, d)))


def seg_chunks(spark: SparkSession, d: str) -> DataFrame:
    return kept(spark, ("seg_chunks", d), lambda: cut_once(spark, d))


def cut_once(spark: SparkSession, d: str) -> DataFrame:
    """``seg_chunks`` for a single reader, which then need not be kept."""
    return segmentation.segment_variable(chunking.line_chunks(files(spark, d)), SPEC)


def seg_hooks(spark: SparkSession, d: str, bits: int = BITS) -> DataFrame:
    return hooks.segment_hooks(seg_chunks(spark, d), bits)


def chosen(spark: SparkSession, d: str, most: int = MOST) -> DataFrame:
    return kept(spark, ("chosen", d, most), lambda: champions.choose_champions(hooks.lookup_asof(seg_hooks(spark, d), CAP), most))


def decisions(spark: SparkSession, d: str) -> DataFrame:
    return kept(spark, ("decisions", d), lambda: dedupe.locate(seg_chunks(spark, d), chosen(spark, d)))


def homes(spark: SparkSession, d: str) -> DataFrame:
    return dedupe.resolve_locations(decisions(spark, d))


CAPACITY = 16384


def packed(spark: SparkSession, d: str) -> DataFrame:
    return kept(spark, ("packed", d), lambda: store.pack_containers(decisions(spark, d).where("verdict = 'new'"), CAPACITY))


def manifest(spark: SparkSession, d: str) -> DataFrame:
    return store.manifest_rows(decisions(spark, d), None, packed(spark, d))


# ----------------------------------------------------------------- chunking


@query(sql.lines("SELECT stream_seq, chunk_no, byte_off, len, h AS hash FROM ch"))
def chunk_lines(spark, d):
    return lines(spark, d).select("stream_seq", "chunk_no", "byte_off", "len", hexed())


_ROW = "concat_ws('|', o_orderkey, o_custkey, o_orderstatus, CAST(CAST(o_totalprice AS DECIMAL(15,2)) AS VARCHAR), strftime(o_orderdate, '%Y-%m-%d'), o_orderpriority)"


@query(f"SELECT 0 AS stream_seq, row_number() OVER (ORDER BY o_orderkey, {_ROW}) - 1 AS chunk_no, octet_length(encode({_ROW})) AS len, sha1({_ROW}) AS hash FROM orders")
def chunk_rows_orders(spark, d):
    columns = [F.col("o_orderkey"), F.col("o_custkey"), F.col("o_orderstatus"), F.col("o_totalprice").cast("decimal(15,2)"), F.date_format("o_orderdate", "yyyy-MM-dd"), F.col("o_orderpriority")]
    return chunking.row_chunks(load(spark, d, "orders"), columns, F.lit(0), [F.col("o_orderkey")]).select("stream_seq", "chunk_no", "len", hexed())


def byte_chunks(spark, d, spec=CutSpec.from_mean(64)):
    return kept(spark, ("bytes", d, spec), lambda: chunking.cdc_chunk(workload.natural(spark, d), spec))


@query(sql.byte_chunks("SELECT stream_seq, chunk_no, byte_off, len, hash FROM chunks"))
def chunk_bytes_docs(spark, d):
    return byte_chunks(spark, d).select("stream_seq", "chunk_no", "byte_off", "len", hexed())


@query(sql.byte_chunks("SELECT count(*) AS n, min(len) AS least, round(avg(len), 6) AS mean, max(len) AS most, round(stddev_pop(len), 6) AS spread FROM chunks", secondary=1_000_000_007))
def chunk_single_divisor(spark, d):
    return chunking.size_stats(byte_chunks(spark, d, CutSpec.from_mean(64).single_divisor()))


@query(sql.query("""SELECT stream_seq, row_number() OVER (PARTITION BY stream_seq ORDER BY file_no, idx) - 1 AS chunk_no, octet_length(piece) AS len, sha1(piece) AS hash
FROM (SELECT stream_seq, file_no, idx, unhex(substr(x, 2 * idx + 1, 512)) AS piece FROM (
  SELECT stream_seq, file_no, hex(encode(payload)) AS x, unnest(range(0, greatest(octet_length(encode(payload)), 1), 256)) AS idx FROM files WHERE payload <> ''))""", sql.NATURAL))  # fmt: skip
def chunk_fixed_docs(spark, d):
    return chunking.fixed_chunk(workload.natural(spark, d), 256).select("stream_seq", "chunk_no", "len", hexed())


@query(sql.byte_chunks("SELECT count(*) AS n, min(len) AS least, round(avg(len), 6) AS mean, max(len) AS most, round(stddev_pop(len), 6) AS spread FROM chunks"))
def chunk_size_stats(spark, d):
    return chunking.size_stats(byte_chunks(spark, d))


@query(sql.lines("SELECT h AS hash, count(*) AS n, min(len) AS len FROM ch GROUP BY h ORDER BY n DESC, h LIMIT 20"))
def chunk_duplicates_top(spark, d):
    return lines(spark, d).groupBy("hash").agg(F.count("*").alias("n"), F.min("len").alias("len")).orderBy(F.desc("n"), "hash").limit(20).select(hexed(), "n", "len")


@query(sql.lines("SELECT count(*) AS n_chunks, sum(len)::BIGINT AS bytes, count(DISTINCT h) AS n_unique FROM ch"))
def chunk_info(spark, d):
    return chunking.extract_chunk_info(lines(spark, d)).agg(F.count("*").alias("n_chunks"), F.sum("len").alias("bytes"), F.count_distinct("hash").alias("n_unique"))


# ----------------------------------------------------------------- segmentation

_SEG = "SELECT seg_id, stream_seq, seg_no, pos, chunk_no, h AS hash, len, cut FROM sc"


@query(sql.segmented(_SEG))
def segment_variable_lines(spark, d):
    return seg_chunks(spark, d).select("seg_id", "stream_seq", "seg_no", "pos", "chunk_no", hexed(), "len", "cut")


@query(sql.query("""SELECT stream_seq, seg_no, s AS first_chunk, e - s AS n_chunks, bytes FROM w3""", sql.DESKTOPS, sql.LINES, """,
fx AS MATERIALIZED (SELECT stream_seq, chunk_no, len, byte_off, byte_off + len AS upto, count(*) OVER (PARTITION BY stream_seq) AS n FROM ch),
nx AS MATERIALIZED (SELECT a.stream_seq, a.chunk_no AS s, a.n, coalesce((SELECT min(b.chunk_no) FROM fx b WHERE b.stream_seq = a.stream_seq AND b.chunk_no > a.chunk_no AND b.upto - a.byte_off > 8192), a.n) AS e FROM fx a),
w3 AS (
  SELECT x.stream_seq, 0::BIGINT AS seg_no, x.s, x.e, (SELECT sum(len) FROM fx f WHERE f.stream_seq = x.stream_seq AND f.chunk_no >= x.s AND f.chunk_no < x.e)::BIGINT AS bytes FROM nx x WHERE s = 0
  UNION ALL
  SELECT x.stream_seq, w.seg_no + 1, x.s, x.e, (SELECT sum(len) FROM fx f WHERE f.stream_seq = x.stream_seq AND f.chunk_no >= x.s AND f.chunk_no < x.e)::BIGINT FROM w3 w JOIN nx x ON x.stream_seq = w.stream_seq AND x.s = w.e
)"""))  # fmt: skip
def segment_fixed_lines(spark, d):
    fixed = segmentation.segment_fixed(lines(spark, d), 8192)
    return fixed.groupBy("stream_seq", "seg_no").agg(F.min("chunk_no").alias("first_chunk"), F.count("*").alias("n_chunks"), F.sum("len").alias("bytes"))


@query()
def segment_variable_bytes(spark, d):
    cut = segmentation.segment_variable(byte_chunks(spark, d), CutSpec.from_mean(32))
    return segmentation.segments(cut)


@query(sql.segmented("SELECT cut, count(*) AS n, min(c) AS least, round(avg(c), 6) AS mean, max(c) AS most, sum(b)::BIGINT AS bytes FROM (SELECT seg_id, any_value(cut) AS cut, count(*) AS c, sum(len) AS b FROM sc GROUP BY seg_id) GROUP BY cut"))
def segment_stats(spark, d):
    return segmentation.segments(seg_chunks(spark, d)).groupBy("cut").agg(F.count("*").alias("n"), F.min("n_chunks").cast("long").alias("least"), F.round(F.avg("n_chunks"), 6).alias("mean"), F.max("n_chunks").cast("long").alias("most"), F.sum("bytes").alias("bytes"))


@query()
def boundary_overlap(spark, d):
    """Mean overlap of the shifted streams' segments with the plain one's of their source, fixed and variable cuts."""
    chunks = checkpointed(chunking.cdc_chunk(workload.prefix_shift(spark, d, 4096), CutSpec.from_mean(64)))
    out = None
    for method, cut in (("fixed", segmentation.segment_fixed(chunks, 8192)), ("variable", segmentation.segment_variable(chunks, CutSpec.from_mean(128)))):
        cut = checkpointed(cut.withColumn("pair", F.floor(F.col("stream_seq") / 2)))
        overlap = segmentation.boundary_overlap(cut.where("stream_seq % 2 = 0"), cut.where("stream_seq % 2 = 1"), ("pair",))
        row = overlap.agg(F.lit(method).alias("method"), F.count("*").alias("n_segments"), F.round(F.avg("overlap"), 6).alias("mean_overlap"))
        out = row if out is None else out.unionByName(row)
    return out


# ----------------------------------------------------------------- hooks

_LZ = "CASE WHEN CAST('0x' || left(h, 8) AS BIGINT) = 0 THEN 32 ELSE 32 - length(bin(CAST('0x' || left(h, 8) AS BIGINT))) END"


@query(sql.segmented(f"SELECT bits, count(*) AS n_hooks, count(DISTINCT h) AS n_distinct FROM (SELECT DISTINCT seg_id, h, {_LZ} AS lz FROM sc), (SELECT unnest(range(0, 9)) AS bits) WHERE lz >= bits GROUP BY bits"))
def hooks_by_rate(spark, d):
    own = seg_hooks(spark, d, 0).withColumn("bits", F.explode(F.sequence(F.lit(0), F.least(F.lit(8), leading_zeros(F.col("hook"))))))
    return own.groupBy("bits").agg(F.count("*").alias("n_hooks"), F.count_distinct("hook").alias("n_distinct"))


@query(sql.segmented("SELECT count(*) AS n_segments, round(avg(n), 6) AS mean_hooks, max(n) AS most_hooks FROM (SELECT s.seg_id, count(hk.hook) AS n FROM (SELECT DISTINCT seg_id FROM sc) s LEFT JOIN hk ON hk.seg_id = s.seg_id GROUP BY s.seg_id)", sql.hooked(BITS)))
def hooks_per_segment(spark, d):
    per = seg_chunks(spark, d).select("seg_id").distinct().join(seg_hooks(spark, d), "seg_id", "left").groupBy("seg_id").agg(F.count("hook").alias("n"))
    return per.agg(F.count("*").alias("n_segments"), F.round(F.avg("n"), 6).alias("mean_hooks"), F.max("n").alias("most_hooks"))


def _indexed(df):
    return df.select(hexed("hook"), F.array_join(F.transform("manifests", lambda m: m.cast("string")), ",").alias("manifests"))


def _index_sql(cap):
    keep = "" if cap is None else f"QUALIFY row_number() OVER (PARTITION BY hook ORDER BY seg_id DESC) <= {cap}"
    return sql.segmented(f"SELECT hook, string_agg(seg_id::VARCHAR, ',' ORDER BY seg_id) AS manifests FROM (SELECT * FROM hk {keep}) GROUP BY hook", sql.hooked(BITS))


@query(_index_sql(None))
def index_uncapped(spark, d):
    return _indexed(hooks.build_index(seg_hooks(spark, d)))


@query(_index_sql(1))
def index_cap1(spark, d):
    return _indexed(hooks.build_index(seg_hooks(spark, d), 1))


@query(_index_sql(3))
def index_cap_l(spark, d):
    return _indexed(hooks.build_index(seg_hooks(spark, d), 3))


@query(sql.segmented("SELECT seg_id, m AS manifest_id, hook FROM cand", sql.hooked(BITS), sql.found(2)))
def index_asof_candidates(spark, d):
    return hooks.lookup_asof(seg_hooks(spark, d), 2).select("seg_id", "manifest_id", hexed("hook"))


@query(_index_sql(2))
def index_update(spark, d):
    """An index of the first half, brought up to date with the second, is the index of all."""
    own = seg_hooks(spark, d)
    half = F.lit(40) * F.lit(segmentation.STREAM_STRIDE)
    return _indexed(hooks.update_index(hooks.build_index(own.where(F.col("seg_id") < half), 2), own.where(F.col("seg_id") >= half), 2))


@query(sql.segmented("SELECT l.seg_id, x.m AS manifest_id, l.hook FROM hk l JOIN (SELECT hook, unnest(list_slice(list(seg_id ORDER BY seg_id DESC), 1, 2)) AS m FROM hk WHERE seg_id < 40 * 4294967296 GROUP BY hook) x ON x.hook = l.hook WHERE l.seg_id >= 40 * 4294967296", sql.hooked(BITS)))
def index_lookup_stored(spark, d):
    """A new batch against the stored index of what came before."""
    own = seg_hooks(spark, d)
    half = F.lit(40) * F.lit(segmentation.STREAM_STRIDE)
    return hooks.lookup(own.where(F.col("seg_id") >= half), hooks.build_index(own.where(F.col("seg_id") < half), 2)).select("seg_id", "manifest_id", hexed("hook"))


@query(sql.segmented("SELECT substr(hook, 3, 8) AS hook, count(DISTINCT seg_id) AS n FROM hk GROUP BY 1", sql.hooked(3)))
def index_truncated_keys(spark, d):
    return hooks.segment_hooks(seg_chunks(spark, d), 3, key_bytes=4).groupBy("hook").agg(F.count("*").alias("n")).select(hexed("hook"), "n")


@query(sql.segmented("SELECT hook, count(*) AS n_segments FROM hk GROUP BY hook ORDER BY n_segments DESC, hook LIMIT 20", sql.hooked(BITS)))
def hot_hooks(spark, d):
    return hooks.hook_histogram(seg_hooks(spark, d)).select(hexed("hook"), "n_segments")


# ----------------------------------------------------------------- champions

_CHAMP = "SELECT seg_id, rank, m AS manifest_id, score FROM champ"


@query(sql.chosen(_CHAMP))
def champions_greedy(spark, d):
    return chosen(spark, d)


@query(sql.chosen(_CHAMP, cap=2))
def champions_rounds(spark, d):
    return champions.choose_champions_rounds(hooks.lookup_asof(seg_hooks(spark, d), 2), MOST).select("seg_id", "rank", "manifest_id", "score")


@query(sql.segmented("SELECT seg_id, row_number() OVER (PARTITION BY seg_id ORDER BY score DESC, m DESC) AS rank, m AS manifest_id, score FROM (SELECT seg_id, m, count(*) AS score FROM cand GROUP BY ALL) QUALIFY row_number() OVER (PARTITION BY seg_id ORDER BY score DESC, m DESC) <= 3", sql.hooked(BITS), sql.found(1)))
def champions_topk(spark, d):
    return champions.choose_topk(hooks.lookup_asof(seg_hooks(spark, d), 1), 3)


@query(f"""WITH RECURSIVE hk AS MATERIALIZED (SELECT DISTINCT l_suppkey::BIGINT AS seg_id, l_partkey AS hook FROM lineitem),
cand AS MATERIALIZED (SELECT seg_id, hook, unnest(e) AS m FROM (
  SELECT seg_id, hook, list(seg_id) OVER (PARTITION BY hook ORDER BY seg_id ROWS BETWEEN 2 PRECEDING AND 1 PRECEDING) AS e FROM hk) WHERE len(e) > 0){sql.rounds(2)}
SELECT seg_id, rank, m AS manifest_id, score FROM champ""")
def champions_example(spark, d):
    """The rule of the choice on suppliers: of those before one that also sold its parts, two of each part at most, the two that cover most of them."""
    own = load(spark, d, "lineitem").select(F.col("l_suppkey").cast("long").alias("seg_id"), F.col("l_partkey").alias("hook")).distinct()
    return champions.choose_champions(hooks.lookup_asof(own, 2), 2)


@query(sql.chosen("SELECT g.m AS most, count(*) AS n_champions, sum(score)::BIGINT AS covered FROM champ JOIN (SELECT unnest(range(1, 4)) AS m) g ON champ.rank <= g.m GROUP BY g.m"))
def champions_m_sweep(spark, d):
    most = F.explode(F.sequence(F.col("rank"), F.lit(3))).alias("most")
    return chosen(spark, d).select(most, "score").groupBy("most").agg(F.count("*").alias("n_champions"), F.sum("score").alias("covered"))


# ----------------------------------------------------------------- dedup and store


@query(sql.segmented("SELECT count(*) AS n_chunks, sum(again)::BIGINT AS n_self FROM (SELECT (row_number() OVER (PARTITION BY seg_id, h ORDER BY pos) > 1)::INT AS again FROM sc)"))
def dedup_self(spark, d):
    return dedupe.mark_self(seg_chunks(spark, d)).agg(F.count("*").alias("n_chunks"), F.sum(F.col("again").cast("long")).alias("n_self"))


@query(sql.decided("SELECT seg_id, pos, h AS hash, len, verdict, CASE WHEN verdict = 'champion' THEN hit_via END AS via_manifest FROM dec"))
def dedup_champions(spark, d):
    return decisions(spark, d).select("seg_id", "pos", hexed(), "len", "verdict", "via_manifest")


_SUMS = """sum(len)::BIGINT AS original_bytes, sum(CASE WHEN verdict = 'new' THEN len ELSE 0 END)::BIGINT AS kept_bytes, count(*) AS n_chunks,
count(*) FILTER (verdict = 'new') AS n_kept, count(*) FILTER (verdict = 'self') AS n_self, count(*) FILTER (verdict = 'champion') AS n_champion, 0::BIGINT AS n_cache"""


@query(sql.decided(f"SELECT seg_id, {_SUMS} FROM dec GROUP BY seg_id"))
def dedup_summary(spark, d):
    return dedupe.summarise(decisions(spark, d), "seg_id")


def _with_snapshot(spark, d, df):
    return df.join(F.broadcast(workload.snapshots(spark, d)), "stream_seq")


@query(sql.decided(f"SELECT p.kind, {_SUMS} FROM dec JOIN (SELECT DISTINCT stream_seq, kind FROM files) p USING (stream_seq) GROUP BY p.kind"))
def dedup_by_kind(spark, d):
    return dedupe.summarise(_with_snapshot(spark, d, decisions(spark, d)), "kind")


_HOMES = """,
ptr AS MATERIALIZED (SELECT DISTINCT seg_id, h, coalesce(hit_via, seg_id) AS via FROM dec WHERE verdict <> 'self'),
chain AS (SELECT seg_id, h, via AS home, 0 AS depth FROM ptr
  UNION ALL SELECT c.seg_id, c.h, p.via, c.depth + 1 FROM chain c JOIN ptr p ON p.seg_id = c.home AND p.h = c.h WHERE p.via <> c.home),
homes AS MATERIALIZED (SELECT seg_id, h, arg_max(home, depth) AS home FROM chain GROUP BY seg_id, h)"""


@query(sql.decided("SELECT seg_id, h AS hash, home FROM homes", _HOMES))
def resolve_locations(spark, d):
    return homes(spark, d).select("seg_id", hexed(), "home")


_PACKED = f""",
nw AS MATERIALIZED (SELECT stream_seq, row_number() OVER w AS i, chunk_no, seg_id, h, len FROM dec WHERE verdict = 'new' WINDOW w AS (PARTITION BY stream_seq ORDER BY chunk_no)),
pk AS (
  SELECT *, stream_seq * 4294967296 AS container_id, 0::BIGINT AS off FROM nw WHERE i = 1
  UNION ALL
  SELECT n.*, CASE WHEN p.off + p.len > 0 AND p.off + p.len + n.len > {CAPACITY} THEN p.container_id + 1 ELSE p.container_id END,
    CASE WHEN p.off + p.len > 0 AND p.off + p.len + n.len > {CAPACITY} THEN 0 ELSE p.off + p.len END
  FROM pk p JOIN nw n ON n.stream_seq = p.stream_seq AND n.i = p.i + 1
)"""


@query(sql.decided("SELECT container_id, count(*) AS n, sum(len)::BIGINT AS bytes, min(chunk_no) AS first_chunk FROM pk GROUP BY container_id", _PACKED))
def containers_packed(spark, d):
    return packed(spark, d).groupBy("container_id").agg(F.count("*").alias("n"), F.sum("len").alias("bytes"), F.min("chunk_no").alias("first_chunk"))


@query(sql.decided("SELECT e.seg_id, e.pos, e.h AS hash, e.len, p.container_id, p.off FROM dec e JOIN homes o ON o.seg_id = e.seg_id AND o.h = e.h JOIN pk p ON p.seg_id = o.home AND p.h = e.h", _HOMES, _PACKED))
def manifest_rows(spark, d):
    return manifest(spark, d).select("seg_id", "pos", hexed(), "len", "container_id", "off")


@query(sql.decided("""SELECT p.container_id, sum(p.len)::BIGINT AS total_bytes, coalesce(sum(p.len) FILTER (l.h IS NOT NULL), 0)::BIGINT AS live_bytes,
round(coalesce(sum(p.len) FILTER (l.h IS NOT NULL), 0) / sum(p.len), 6) AS use
FROM pk p LEFT JOIN (SELECT DISTINCT o.home, e.h FROM dec e JOIN homes o ON o.seg_id = e.seg_id AND o.h = e.h WHERE e.stream_seq >= 20) l ON l.home = p.seg_id AND l.h = p.h GROUP BY p.container_id""", _HOMES, _PACKED))  # fmt: skip
def gc_report(spark, d):
    return store.gc_report(packed(spark, d), store.retire(manifest(spark, d), list(range(20))))


@query(f"SELECT *, CASE WHEN live_bytes = 0 THEN 'drop' ELSE 'merge' END AS action FROM ({ORACLES['gc_report']}) WHERE use < 0.6")
def compact_plan(spark, d):
    return store.compact_plan(store.gc_report(packed(spark, d), store.retire(manifest(spark, d), list(range(20)))), 0.6)


@query(sql.decided("""SELECT raw, n * 20 AS hashes_up, ceil(n / 8)::BIGINT AS answer_down, kept AS chunks_up, n * 20 + ceil(n / 8)::BIGINT + kept AS wire, round(1 - (n * 20 + ceil(n / 8)::BIGINT + kept) / raw, 6) AS saving
FROM (SELECT sum(len)::BIGINT AS raw, count(*) AS n, sum(len) FILTER (verdict = 'new')::BIGINT AS kept FROM dec)"""))  # fmt: skip
def wire_cost(spark, d):
    return dedupe.wire_cost(decisions(spark, d))


@query()
def restore_check(spark, d):
    """Every stream put together again from containers: (stream_seq, n_bytes, same).

    Its files are restored one by one, each from its part of the stream's manifest, and must have
    the bytes of the original by length and SHA-256. Frames that are done with leave the disk before the next.
    """
    with dropping(spark):
        decided, at_decided = _decided(spark, d)
        freed(spark)
        originals = files(spark, d).select("stream_seq", store.file_key(), F.coalesce(F.octet_length("payload"), F.lit(0)).cast("long").alias("n_bytes"), F.unhex(F.sha2(F.coalesce("payload", F.lit(b"")), 256)).alias("digest"))
        originals, at_originals = written(originals, "originals")
        places = store.pack_containers(decided.where("verdict = 'new'"), CAPACITY)
        listed = store.manifest_rows(decided, None, places, "verdict").withColumn("stream_seq", F.floor(F.col("seg_id") / segmentation.STREAM_STRIDE).cast("int"))
        recipes, at_recipes = written(store.file_recipes(listed, originals), "recipes")
        removed(spark, at_decided)
        freed(spark)
        stored = workload.desktops(spark, d, beside=store.stores(recipes))
        folders = [at_originals, at_recipes]

        def keep(served):
            served, at = written(served, "served")
            folders.append(at)
            freed(spark)
            return served

        again = store.restore_files(recipes, store.stored_parts(stored), keep)
        both = originals.join(again.withColumnsRenamed({"n_bytes": "n_again", "digest": "digest_again"}), ["stream_seq", "file_no"], "full_outer")
        same = F.when(F.col("n_again").isNull(), F.col("n_bytes") == 0).otherwise((F.col("n_bytes") == F.col("n_again")) & (F.col("digest") == F.col("digest_again")))
        rows = both.groupBy("stream_seq").agg(F.sum("n_bytes").alias("n_bytes"), F.min(F.coalesce(same, F.lit(False))).alias("same")).collect()
        for folder in folders:
            removed(spark, folder)
    freed(spark)
    return spark.createDataFrame(rows, "stream_seq int, n_bytes long, same boolean")


def _decided(spark, d):
    """``decisions``, written; nothing else of them is kept."""
    seg = cut_once(spark, d).persist()
    picked, at_picked = written(champions.choose_champions(hooks.lookup_asof(hooks.segment_hooks(seg, BITS), CAP), MOST), "picked")
    freed(spark)
    out = written(dedupe.locate(seg, picked).select("stream_seq", "seg_id", "pos", "chunk_no", "hash", "len", "verdict", "home"), "decided")
    seg.unpersist()
    removed(spark, at_picked)
    return out


@query(f"SELECT stream_seq::INT AS stream_seq, containers, bytes, round(containers / (bytes / 1048576.0), 6) AS containers_per_mb FROM (SELECT seg_id // 4294967296 AS stream_seq, count(DISTINCT container_id) AS containers, sum(len)::BIGINT AS bytes FROM ({ORACLES['manifest_rows']}) GROUP BY 1)")
def restore_spread(spark, d):
    return store.restore_spread(manifest(spark, d))


@query()
def manifest_lru(spark, d):
    out = None
    for size in (1, 10, 100):
        row = store.simulate_lru(chosen(spark, d, 10), size).withColumn("size", F.lit(size))
        out = row if out is None else out.unionByName(row)
    return out


@query()
def compression_factor(spark, d):
    chunks = chunking.cdc_chunk(workload.natural(spark, d), CutSpec.from_mean(256), with_payload=True)
    out = None
    for group in (1, 32):
        row = store.compression_factor(chunks, group=group).withColumn("chunks_at_once", F.lit(group))
        out = row if out is None else out.unionByName(row)
    return out


# ----------------------------------------------------------------- baselines


@query(sql.lines("SELECT sum(n)::BIGINT AS n_chunks, count(*) AS n_unique, sum(b)::BIGINT AS original_bytes, sum(len)::BIGINT AS unique_bytes, round(sum(b) / sum(len), 6) AS exact_df FROM (SELECT h, count(*) AS n, sum(len) AS b, min(len) AS len FROM ch GROUP BY h)"))
def exact_full_index(spark, d):
    return baselines.exact_dedup(lines(spark, d))


def _mean_sql(mean):
    s = CutSpec.from_mean(mean)
    body = f"SELECT {mean} AS chunk_mean, count(*) AS n_chunks, count(DISTINCT hash) AS n_unique, round(sum(len) / (SELECT sum(len) FROM (SELECT DISTINCT hash, len FROM chunks)), 6) AS exact_df FROM chunks"
    return sql.byte_chunks(body, s.least, s.most, s.primary, s.secondary)


@query(" UNION ALL ".join(f"SELECT * FROM ({_mean_sql(m)})" for m in (128, 256, 512)))
def exact_chunk_sizes(spark, d):
    """Smaller chunks find more: the exact factor at three mean sizes."""
    out = None
    for mean in (128, 256, 512):
        row = baselines.exact_dedup(byte_chunks(spark, d, CutSpec.from_mean(mean))).select(F.lit(mean).alias("chunk_mean"), "n_chunks", "n_unique", "exact_df")
        out = row if out is None else out.unionByName(row)
    return out


@query(sql.lines("SELECT DISTINCT h AS hash, len FROM ch WHERE stream_seq >= 40 AND h NOT IN (SELECT h FROM ch WHERE stream_seq < 40)"))
def batch_join_dedup(spark, d):
    return baselines.batch_join_dedup(lines(spark, d).where("stream_seq >= 40"), lines(spark, d).where("stream_seq < 40")).select(hexed(), "len")


@query("SELECT sum(n)::BIGINT AS n_files, count(*) AS n_distinct, round(sum(n * b) / sum(b), 6) AS file_df FROM (SELECT text, count(*) AS n, any_value(octet_length(encode(text))) AS b FROM documents WHERE text IS NOT NULL GROUP BY text)")
def whole_file_dedup(spark, d):
    return baselines.file_dedup(load(spark, d, "documents"))


_ORACLE_GREEDY = """,
ow AS MATERIALIZED (SELECT seg_id, h AS hook, min(len) AS w FROM sc GROUP BY ALL),
cand AS MATERIALIZED (SELECT a.seg_id, a.hook, a.w, b.seg_id AS m FROM ow a JOIN ow b ON a.hook = b.hook AND b.seg_id < a.seg_id)"""


def _weighted_rounds(most):
    return sql.rounds(most).replace("count(*) AS score", "sum(w)::BIGINT AS score").replace("ORDER BY count(*) DESC", "ORDER BY sum(w) DESC")


@query(sql.segmented(_CHAMP, _ORACLE_GREEDY, _weighted_rounds(3)))
def oracle_greedy(spark, d):
    return kept(spark, ("oracle", d), lambda: baselines.oracle_greedy(cut_once(spark, d), 3))


BLOOM_BITS = 40_009
_FIRSTS = ", fs AS MATERIALIZED (SELECT h, min(stream_seq * 1099511627776 + chunk_no) AS first FROM ch GROUP BY h)"
_PLACES = f", pl AS MATERIALIZED (SELECT DISTINCT h, first, CAST('0x' || substr(h, 8 * i + 1, 8) AS BIGINT) % {BLOOM_BITS} AS idx FROM fs, (SELECT unnest(range(0, 4)) AS i))"


@query(sql.query("SELECT h AS hash, first, min((since < first)::INT) = 1 AS false_positive FROM pl JOIN (SELECT idx, min(first) AS since FROM pl GROUP BY idx) USING (idx) GROUP BY h, first", sql.DESKTOPS, sql.LINES, _FIRSTS, _PLACES))
def bloom_asof(spark, d):
    return baselines.bloom_asof(lines(spark, d), BLOOM_BITS).select(hexed(), "first", "false_positive")


@query(sql.query("SELECT count(DISTINCT idx) AS bits_set FROM pl", sql.DESKTOPS, sql.LINES, _FIRSTS, _PLACES))
def bloom_fill(spark, d):
    bloom = baselines.bloom_build(lines(spark, d).select("hash").distinct(), BLOOM_BITS)
    return bloom.agg(F.sum(F.bitmap_count("bitmap")).alias("bits_set"))


@query(sql.query("SELECT count(*) AS n_asked, sum(maybe)::BIGINT AS n_maybe FROM (SELECT a.h, min((b.idx IS NOT NULL)::INT) AS maybe FROM pl a LEFT JOIN (SELECT DISTINCT idx FROM pl WHERE first < 20 * 1099511627776) b USING (idx) GROUP BY a.h)", sql.DESKTOPS, sql.LINES, _FIRSTS, _PLACES))
def bloom_membership(spark, d):
    """A filter of the first fulls, asked for every chunk: no known chunk is denied."""
    bloom = baselines.bloom_build(lines(spark, d).where("stream_seq < 20").select("hash").distinct(), BLOOM_BITS)
    return baselines.bloom_test(lines(spark, d), bloom, BLOOM_BITS).agg(F.count("*").alias("n_asked"), F.sum(F.col("maybe").cast("long")).alias("n_maybe"))


def _paged(spark, d, chunks):
    """The filter has 8 bits for each distinct chunk."""
    firsts = checkpointed(baselines.first_seen(chunks).select("hash", "first"))
    bits = 8 * max(1, firsts.count())
    fresh = chunks.withColumn("place", baselines.chunk_order()).join(firsts, "hash").where("place = first").withColumn("seg_id", F.lit(0).cast("long"))
    return baselines.bloom_paged_sim(baselines.attach_home(chunks, store.pack_containers(fresh, CAPACITY), baselines.bloom_asof(chunks, bits)), 8)


@query()
def bloom_paged_sim(spark, d):
    return _paged(spark, d, lines(spark, d))


# ----------------------------------------------------------------- measures


@query(sql.decided("""SELECT n_chunks, n_kept, n_unique, round(100.0 * (n_kept - n_unique) / (n_chunks - n_unique), 6) AS dup_left_pct, round(original / kept, 6) AS df, round(original / uniq, 6) AS exact_df
FROM (SELECT count(*) AS n_chunks, count(*) FILTER (verdict = 'new') AS n_kept, count(DISTINCT h) AS n_unique, sum(len) AS original, sum(len) FILTER (verdict = 'new') AS kept FROM dec), (SELECT sum(len) AS uniq FROM (SELECT h, min(len) AS len FROM sc GROUP BY h))"""))  # fmt: skip
def dup_left(spark, d):
    return metrics.run_stats(decisions(spark, d), chosen(spark, d)).select("n_chunks", "n_kept", "n_unique", "dup_left_pct", "df", "exact_df")


_LOADS = """SELECT n_segments, n_loads, round(n_loads / n_segments, 6) AS loads_per_segment, round(n_loads / (bytes / 1048576.0), 6) AS loads_per_mb, round(1 / (n_loads / (bytes / 1048576.0) * 0.02), 6) AS mb_s_bound
FROM (SELECT count(DISTINCT seg_id) AS n_segments, sum(len)::BIGINT AS bytes FROM sc), (SELECT count(*) AS n_loads FROM champ)"""


@query(sql.chosen(_LOADS))
def loads_per_segment(spark, d):
    return metrics.loads_per_segment(seg_chunks(spark, d), chosen(spark, d))


@query(sql.chosen("SELECT seg_id // 4294967296 AS stream_seq, n, round(n / (bytes / 1048576.0), 6) AS loads_per_mb FROM (SELECT s.seg_id // 4294967296 * 4294967296 AS seg_id, sum(n)::BIGINT AS n, sum(bytes)::BIGINT AS bytes FROM (SELECT seg_id, sum(len) AS bytes FROM sc GROUP BY seg_id) s LEFT JOIN (SELECT seg_id, count(*) AS n FROM champ GROUP BY seg_id) c ON c.seg_id = s.seg_id GROUP BY 1) WHERE n IS NOT NULL"))
def loads_per_mb(spark, d):
    sizes = segmentation.segments(seg_chunks(spark, d)).select("seg_id", "stream_seq", "bytes")
    loads = chosen(spark, d).groupBy("seg_id").agg(F.count("*").alias("n"))
    per = sizes.join(loads, "seg_id", "left").groupBy("stream_seq").agg(F.sum("n").alias("n"), F.sum("bytes").alias("bytes")).where("n is not null")
    return per.select("stream_seq", "n", F.round(F.col("n") / (F.col("bytes") / F.lit(1048576.0)), 6).alias("loads_per_mb"))


@query(sql.lines("""SELECT count(*) AS n_repeated, sum((again > 1)::INT)::BIGINT AS n_local, round(sum((again > 1)::INT) / count(*), 6) AS share FROM (
SELECT row_number() OVER (PARTITION BY h ORDER BY stream_seq, chunk_no) AS place, row_number() OVER (PARTITION BY h, nx ORDER BY stream_seq, chunk_no) AS again
FROM (SELECT stream_seq, chunk_no, h, lead(h) OVER (PARTITION BY stream_seq ORDER BY chunk_no) AS nx FROM ch) WHERE nx IS NOT NULL) WHERE place > 1"""))  # fmt: skip
def chunk_locality(spark, d):
    return metrics.chunk_locality(lines(spark, d))


@query(sql.decided("""SELECT round(kept / original, 6) AS chunks_written, round(n * 40 / original, 6) AS manifests_written, round(loaded / original, 6) AS manifests_loaded
FROM (SELECT sum(len)::BIGINT AS original, sum(len) FILTER (verdict = 'new')::BIGINT AS kept, count(*) AS n FROM dec),
(SELECT coalesce(sum(z.n), 0)::BIGINT * 40 AS loaded FROM champ c JOIN (SELECT seg_id AS m, count(*) AS n FROM sc GROUP BY seg_id) z ON z.m = c.m)"""))
def io_budget(spark, d):
    return metrics.io_budget(decisions(spark, d), chosen(spark, d))


def _contributors(method, cut):
    """Its row; on return nothing refers to what was shuffled for it."""
    shared = near_best.shared_chunks(cut).persist()
    ranked = near_best.near_best(shared, 10).select("seg_id", "rank", F.col("score").alias("len"))
    rows = metrics.contributors(ranked).agg(F.lit(method).alias("method"), F.count("*").alias("n_segments"), F.round(F.avg("n"), 6).alias("mean_contributors")).collect()
    shared.unpersist()
    return rows


@query()
def contributors(spark, d):
    """Champions of the near-best choice that bring a twentieth or more, by segmentation."""
    rows = []
    for method, cut in (("variable", segmentation.segment_variable(lines(spark, d), SPEC)), ("fixed", segmentation.segment_fixed(lines(spark, d), 8192))):
        with dropping(spark):
            rows += _contributors(method, cut)
        freed(spark)
    return spark.createDataFrame(rows, "method string, n_segments long, mean_contributors double")


#: The models take the documents' bytes as what a store of chunks holds; exact whole numbers, so both sides round alike.
_BYTES = "(SELECT coalesce(sum(octet_length(encode(text))), 0)::BIGINT AS size FROM documents) s"


def _stored(spark, d):
    """(size): the bytes of all documents."""
    return load(spark, d, "documents").agg(F.coalesce(F.sum(F.octet_length("text")), F.lit(0)).cast("long").alias("size"))


def _each(values, name):
    return F.explode(F.array(*(F.lit(v) for v in values))).alias(name)


@query(f"SELECT r.rate, round(21.714285714285715 * (s.size * 2 / 4096) / r.rate / 1048576, 6) AS ram_mib FROM {_BYTES}, (SELECT unnest([32, 64, 128, 256, 512]) AS rate) r")
def ram_model(spark, d):
    """RAM of the sampled index of a disk as large as the documents, by sampling rate."""
    return _stored(spark, d).select("size", _each((32, 64, 128, 256, 512), "rate")).select("rate", F.round(cost_model.hook_index_ram(4096, 1 / F.col("rate"), F.col("size")) / cost_model.MIB, 6).alias("ram_mib"))


@query(f"SELECT c.chunk, round(s.size * 2 / c.chunk / 1048576, 6) AS ram_mib FROM {_BYTES}, (SELECT unnest([4096, 8192, 16384, 32768]) AS chunk) c")
def bloom_ram_model(spark, d):
    """RAM of a Bloom filter of a disk as large as the documents, by chunk size."""
    return _stored(spark, d).select("size", _each((4096, 8192, 16384, 32768), "chunk")).select("chunk", F.round(cost_model.bloom_ram(F.col("chunk"), F.col("size")) / cost_model.MIB, 6).alias("ram_mib"))


@query(f"SELECT round(s.size / 4096 / 1e3, 6) AS thousand_chunks, round(s.size / 4096 * 40 / 1e6, 6) AS index_mb, round(1 / 0.004, 6) AS lookups_per_s, round(4096 / 0.004 / 1e6, 6) AS mb_per_s, round(s.size / (4096 / 0.004), 6) AS seconds FROM {_BYTES}")
def full_index_model(spark, d):
    """The full index of the documents, and the time of storing them at a seek per chunk."""
    index, rate = cost_model.full_index_size(F.col("size"), 4096), cost_model.full_index_rate(4096)
    return _stored(spark, d).select(F.round(index / 40 / 1e3, 6).alias("thousand_chunks"), F.round(index / 1e6, 6).alias("index_mb"), F.lit(250.0).alias("lookups_per_s"), F.lit(round(rate / 1e6, 6)).alias("mb_per_s"), F.round(F.col("size") / F.lit(rate), 6).alias("seconds"))


@query(f"SELECT t.drives, round(t.drives / (0.2 * 0.02), 6) AS mb_per_s, round(s.size / 1e6 / (t.drives / (0.2 * 0.02)), 6) AS seconds FROM {_BYTES}, (VALUES (1), (10)) t(drives)")
def seek_bound_model(spark, d):
    """The rate that loading champions allows, and the time of storing the documents at it, by drives."""
    rate = F.col("drives") / F.lit(0.2 * cost_model.CHAMPION_SEEK_S)
    return _stored(spark, d).select("size", _each((1, 10), "drives")).select("drives", F.round(rate, 6).alias("mb_per_s"), F.round(F.col("size") / F.lit(1e6) / rate, 6).alias("seconds"))


@query(f"SELECT round(s.size * (1 + 29 * 0.05::DOUBLE), 6) AS bytes_stored, round(1 / 2.45, 6) AS more_of_stored, round(1 / 3.45, 6) AS share_of_total FROM {_BYTES}")
def holding_area_model(spark, d):
    """What thirty fulls of the documents take, at 5 % of change, and what one more that is held back adds."""
    stored, more, share = cost_model.holding_area(30, 0.05)
    return _stored(spark, d).select(F.round(F.col("size") * F.lit(stored), 6).alias("bytes_stored"), F.lit(round(more, 6)).alias("more_of_stored"), F.lit(round(share, 6)).alias("share_of_total"))


query(ORACLES["full_index_model"], "model_full_index")(full_index_model)
query(ORACLES["seek_bound_model"], "model_seek_bound")(seek_bound_model)

from segdedup.plans import grids, relational, streams  # noqa: E402, F401
