"""Sampled hashes of segments and the index from them to manifests."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from segdedup.functions.hashing import hook_key, is_hook


def segment_hooks(seg_chunks: DataFrame, bits: int, key_bytes: int | None = None) -> DataFrame:
    """(seg_id, hook): distinct sampled hashes; the sample is taken before anything moves, and moves once, by hook, as the index needs it."""
    return seg_chunks.where(is_hook(F.col("hash"), bits)).select("seg_id", hook_key(F.col("hash"), bits, key_bytes).alias("hook")).repartition("hook").distinct()


def build_index(seg_hooks: DataFrame, cap: int | None = None) -> DataFrame:
    """(hook, manifests): ids in store order, the newest ``cap`` of them."""
    if cap == 1:
        return seg_hooks.groupBy("hook").agg(F.array(F.max("seg_id")).alias("manifests"))
    if cap is not None:
        newest = Window.partitionBy("hook").orderBy(F.desc("seg_id"))
        seg_hooks = seg_hooks.withColumn("age", F.row_number().over(newest)).where(F.col("age") <= cap)
    return seg_hooks.groupBy("hook").agg(F.sort_array(F.collect_list("seg_id")).alias("manifests"))


def lookup_asof(seg_hooks: DataFrame, cap: int | None = 1) -> DataFrame:
    """(seg_id, manifest_id, hook, recency): what each segment finds in the index as it stood before it.

    The index at a segment holds the last ``cap`` earlier segments of each hook, whatever was
    deduplicated: a window frame over the hook's segments. recency counts from the newest, so
    the answer for a smaller cap is the part with recency <= cap.
    """
    own = Window.partitionBy("hook").orderBy("seg_id")
    frame = own.rowsBetween(Window.unboundedPreceding if cap is None else -cap, -1)
    held = seg_hooks.select("seg_id", "hook", F.collect_list("seg_id").over(frame).alias("earlier")).where(F.size("earlier") > 0)
    found = held.select("seg_id", "hook", F.size("earlier").alias("n"), F.posexplode("earlier").alias("at", "manifest_id"))
    return found.select("seg_id", "manifest_id", "hook", (F.col("n") - F.col("at")).alias("recency"))


def lookup(seg_hooks: DataFrame, index: DataFrame) -> DataFrame:
    """(seg_id, manifest_id, hook) of a batch against a stored index; Spark chooses the join by size."""
    return seg_hooks.join(index, "hook").select("seg_id", F.explode("manifests").alias("manifest_id"), "hook")


def update_index(index: DataFrame, new_hooks: DataFrame, cap: int | None = None) -> DataFrame:
    """The index after a batch was stored."""
    old = index.select(F.explode("manifests").alias("seg_id"), "hook")
    return build_index(old.unionByName(new_hooks.select("seg_id", "hook")), cap)


def hook_histogram(seg_hooks: DataFrame, top: int = 20) -> DataFrame:
    """The hooks held by most segments."""
    return seg_hooks.groupBy("hook").agg(F.count("*").alias("n_segments")).orderBy(F.desc("n_segments"), "hook").limit(top)
