"""Accuracy and cost, measured on the results of a run."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from segdedup.operators import cost_model
from segdedup.operators.baselines import exact_dedup, next_of
from segdedup.operators.dedupe import summarise


def dup_left(kept: F.Column, unique: F.Column, total: F.Column) -> F.Column:
    """Per cent of the duplicates that were not removed."""
    return F.round(F.try_divide(100.0 * (kept - unique), total - unique), 6)


def run_stats(decisions: DataFrame, champions: DataFrame, index: DataFrame | None = None) -> DataFrame:
    """One row: sizes, dedup factor, duplicates left, loads per segment and per MB, index entries."""
    total = summarise(decisions)
    exact = exact_dedup(decisions).select("n_unique", "exact_df")
    loaded = champions.where("loaded") if "loaded" in champions.columns else champions
    loads = loaded.agg(F.count("*").alias("n_loads"))
    segments = decisions.agg(F.count_distinct("seg_id").alias("n_segments"))
    row = total.crossJoin(exact).crossJoin(loads).crossJoin(segments)  # single rows
    if index is not None:
        row = row.crossJoin(index.agg(F.count("*").alias("n_index_keys"), F.sum(F.size("manifests")).alias("n_index_ids")))
    mb = F.col("original_bytes") / F.lit(float(cost_model.MIB))
    return row.withColumns({
        "df": F.round(F.col("original_bytes") / F.col("kept_bytes"), 6),
        "dup_left_pct": dup_left(F.col("n_kept"), F.col("n_unique"), F.col("n_chunks")),
        "loads_per_segment": F.round(F.col("n_loads") / F.col("n_segments"), 6),
        "loads_per_mb": F.round(F.col("n_loads") / mb, 6),
    })


def loads_per_segment(seg_chunks: DataFrame, champions: DataFrame) -> DataFrame:
    """(n_segments, n_loads, loads_per_segment, loads_per_mb, mb_s_bound)."""
    size = seg_chunks.agg(F.count_distinct("seg_id").alias("n_segments"), F.sum("len").alias("bytes"))
    row = size.crossJoin(champions.agg(F.count("*").alias("n_loads")))  # single rows
    per_mb = F.col("n_loads") / (F.col("bytes") / F.lit(float(cost_model.MIB)))
    return row.select("n_segments", "n_loads", F.round(F.col("n_loads") / F.col("n_segments"), 6).alias("loads_per_segment"), F.round(per_mb, 6).alias("loads_per_mb"), F.round(1 / (per_mb * cost_model.CHAMPION_SEEK_S), 6).alias("mb_s_bound"))


def dup_left_by_m(added: DataFrame, own: int, total: int, unique: int, most: int) -> DataFrame:
    """(m, kept, dup_left_pct) for 0 .. most champions, from (rank, n): of the ``own`` distinct chunks of segments, those that each rank removes."""
    grid = added.sparkSession.range(most + 1).select(F.col("id").cast("int").alias("m"))
    kept = grid.join(F.broadcast(added), F.col("rank") <= F.col("m"), "left").groupBy("m").agg((F.lit(own) - F.coalesce(F.sum("n"), F.lit(0))).cast("long").alias("kept"))
    return kept.select("m", "kept", dup_left(F.col("kept"), F.lit(unique), F.lit(total)).alias("dup_left_pct"))


def chunk_locality(chunks: DataFrame) -> DataFrame:
    """Of repeated pairs of place, the share where the chunk after a repeated chunk repeats too.

    A repeated chunk (not the first of its hash) counts as local if the one after it in its
    stream also came after an earlier copy of it.
    """
    pairs = next_of(chunks)
    order = Window.partitionBy("hash").orderBy("stream_seq", "chunk_no")
    same = Window.partitionBy("hash", "next").orderBy("stream_seq", "chunk_no")
    marked = pairs.where("next is not null").withColumns({"place": F.row_number().over(order), "again": F.row_number().over(same)})
    return marked.where("place > 1").agg(F.count("*").alias("n_repeated"), F.sum((F.col("again") > 1).cast("long")).alias("n_local")).withColumn("share", F.round(F.col("n_local") / F.col("n_repeated"), 6))


def contributors(ranked: DataFrame, share: float = 0.05) -> DataFrame:
    """(seg_id, n): champions that bring at least a share of a segment's removed bytes; ranked: (seg_id, rank, len)."""
    found = ranked.where("rank is not null").groupBy("seg_id", "rank").agg(F.sum("len").alias("bytes"))
    total = Window.partitionBy("seg_id")
    return found.withColumn("all", F.sum("bytes").over(total)).where(F.col("bytes") >= share * F.col("all")).groupBy("seg_id").agg(F.count("*").alias("n"))


def io_budget(decisions: DataFrame, champions: DataFrame, entry: int = cost_model.FULL_ENTRY) -> DataFrame:
    """Bytes per ingested byte: new chunks, manifests written, manifests loaded."""
    sizes = decisions.groupBy("seg_id").agg((F.count("*") * entry).alias("manifest_bytes"))
    loaded = champions.join(sizes.withColumnRenamed("seg_id", "manifest_id"), "manifest_id").agg(F.coalesce(F.sum("manifest_bytes"), F.lit(0)).alias("loaded"))
    written = sizes.agg(F.sum("manifest_bytes").alias("written"))
    row = summarise(decisions).crossJoin(loaded).crossJoin(written)  # single rows
    return row.select(*(F.round(F.col(c) / F.col("original_bytes"), 6).alias(n) for c, n in (("kept_bytes", "chunks_written"), ("written", "manifests_written"), ("loaded", "manifests_loaded"))))
