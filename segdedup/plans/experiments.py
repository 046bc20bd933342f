"""Runs of the whole method, and grids of runs that share their work."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from segdedup.functions.hashing import is_hook, leading_zeros
from segdedup.operators import champions, dedupe, hooks, metrics, near_best, segmentation
from segdedup.sources.tables import dropping, removed, settled, written
from segdedup.spec import RunConfig


@dataclass(frozen=True)
class RunResult:
    seg_chunks: DataFrame
    champions: DataFrame
    decisions: DataFrame
    stats: DataFrame

    def release(self) -> None:
        """Once the figures are taken, the chunk tables need not be kept."""
        for df in (self.decisions, self.champions, self.seg_chunks):
            df.unpersist()


def segmented(chunks: DataFrame, config: RunConfig) -> DataFrame:
    if config.segmentation == "fixed":
        return segmentation.segment_fixed(chunks, config.goal_bytes)
    return segmentation.segment_variable(chunks, config.segments)


def run(chunks: DataFrame, config: RunConfig) -> RunResult:
    """Segments, champions, verdicts and totals of one configuration over a whole history of chunks.

    What an index holds at a segment depends only on the segments before it, not on what was
    removed from them, so all segments choose and compare at once.
    """
    seg_chunks = segmented(chunks, config).persist()
    seg_hooks = hooks.segment_hooks(seg_chunks, config.bits, config.key_bytes)
    candidates = hooks.lookup_asof(seg_hooks, config.ids_per_hook)
    if config.carry_previous:
        chosen = champions.choose_champions_rounds(candidates, config.max_champions, True, seg_hooks)
    else:
        chosen = champions.choose_champions(candidates, config.max_champions)
    chosen = chosen.persist()
    decisions = dedupe.mark_against(seg_chunks, chosen).persist()
    return RunResult(seg_chunks, chosen, decisions, metrics.run_stats(decisions, chosen, hooks.build_index(seg_hooks, config.ids_per_hook)))


def ranked_chunks(seg_chunks: DataFrame, chosen: DataFrame) -> DataFrame:
    """(seg_id, hash, len, rank): for each distinct chunk of a segment the first champion that lists it.

    Verdicts for any smaller number of champions follow from the ranks.
    """
    return dedupe.locate(seg_chunks, chosen).where("verdict != 'self'").select("seg_id", "hash", "len", "rank")


def run_grid(seg_chunks: DataFrame, bits: list[int], caps: list[int | None], most: int, show: list[int]) -> DataFrame:
    """(bits, cap, m, kept_chunks, kept_bytes, n_loads, df, dup_left_pct, …) of every combination; cap 0: no cap.

    One window answers all rates (a hook's postings do not depend on the rate) and all caps
    (by recency); champions of ``most`` serve every smaller number. No cap looks among all earlier
    segments without pairs for common hooks. All are chosen in one pass by segment, then judged;
    only sums come from that. What one step shuffled or stored goes before the next.
    """
    spark, widest = seg_chunks.sparkSession, max((cap for cap in caps if cap is not None), default=1)
    own = hooks.segment_hooks(seg_chunks, min(bits))
    candidates = hooks.lookup_asof(own, widest).withColumn("zeros", leading_zeros(F.col("hook")))
    grid = [(n, cap or 0) for n in bits for cap in caps]
    shared, folders = None, []
    if None in caps:
        shared = {}
        for n in bits:
            sample = own.where(is_hook(F.col("hook"), n)).select("seg_id", F.col("hook").alias("hash"), F.lit(1).alias("len"))
            with dropping(spark):
                shared[n], folder = written(near_best.shared_chunks(sample, "chunks"), "hooks")
            folders.append(folder)
    with dropping(spark):
        chosen, folder = written(champions.choose_grid(candidates, bits, caps, most, shared), "chosen")
    for x in folders:
        removed(spark, x)
    sums = dedupe.tally(seg_chunks, chosen, len(grid), most)
    codes = settled(chosen.groupBy("code").agg(F.count("*").alias("n")))
    removed(spark, folder)
    found = [tuple(r) for r in sums.collect()]
    loads = [(champions.ranks_of(code, len(grid), most), n) for code, n in (tuple(r) for r in codes.collect())]

    def of(at: int, upto: int = 0) -> tuple[int, int]:
        part = [(n, b) for x, rank, n, b in found if x == at and rank <= upto]
        return sum(n for n, _ in part), sum(b for _, b in part)

    own, (n_chunks, original), (n_unique, unique), (n_segments, _) = (of(x) for x in (dedupe.ALL, dedupe.CHUNKS, dedupe.HASHES, dedupe.SEGMENTS))
    rows = []
    for at, (n, cap) in enumerate(grid):
        for m in show:
            gone = of(at, m)
            rows.append((n, cap, m, own[0] - gone[0], own[1] - gone[1], sum(k for ranks, k in loads if 0 < ranks[at] <= m), n_chunks, original, n_unique, unique, n_segments))
    full = seg_chunks.sparkSession.createDataFrame(rows, "bits int, cap int, m int, kept_chunks long, kept_bytes long, n_loads long, n_chunks long, original_bytes long, n_unique long, unique_bytes long, n_segments long")
    full = full.withColumn("exact_df", F.round(F.col("original_bytes") / F.col("unique_bytes"), 6))
    return full.select(
        "bits", "cap", "m", "kept_chunks", "kept_bytes", "n_loads", "n_segments", "n_unique", "exact_df",
        F.round(F.col("original_bytes") / F.col("kept_bytes"), 6).alias("df"),
        metrics.dup_left(F.col("kept_chunks"), F.col("n_unique"), F.col("n_chunks")).alias("dup_left_pct"),
        F.round(F.col("n_loads") / F.col("n_segments"), 6).alias("loads_per_segment"),
        F.round(F.col("n_loads") / (F.col("original_bytes") / F.lit(1048576.0)), 6).alias("loads_per_mb"),
        F.round(F.col("n_chunks") / F.col("n_segments") / F.pow(F.lit(2.0), F.col("bits")), 6).alias("hooks_per_segment"),
    )
