"""The choice of a few similar earlier segments."""

from __future__ import annotations

import heapq
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from segdedup.operators.folds import fold, whole_groups
from segdedup.operators.near_best import near_best

CHAMPIONS = "seg_id long, rank int, manifest_id long, score long"


def greedy(owners: dict[int, int], weights: list[int] | None, most: int) -> list[tuple[int, int]]:
    """(manifest, gain) chosen one at a time by largest gain over uncovered hooks; ties to the larger id.

    owners: manifest -> bit set of hooks. Gains only shrink as more is covered, so an old gain
    is an upper bound and most manifests are weighed again only when they reach the top.
    """

    def gain(bits: int) -> int:
        if weights is None:
            return bits.bit_count()
        total = 0
        while bits:
            low = bits & -bits
            total += weights[low.bit_length() - 1]
            bits ^= low
        return total

    heap = [(-gain(bits), -m) for m, bits in owners.items()]
    heapq.heapify(heap)
    covered, out = 0, []
    while heap and len(out) < most:
        bound, negative = heap[0]
        now = gain(owners[-negative] & ~covered)
        if now == 0:
            heapq.heappop(heap)
        elif -now > bound:
            heapq.heapreplace(heap, (-now, negative))
        else:
            heapq.heappop(heap)
            out.append((-negative, now))
            covered |= owners[-negative]
    return out


def choose_champions(candidates: DataFrame, most: int, weight: str | None = None) -> DataFrame:
    """(seg_id, rank, manifest_id, score): greedy choice by coverage of visible hooks.

    candidates: (seg_id, manifest_id, hook[, weight]). A hook counts once for a segment and no
    more once a chosen manifest is known to hold it; choice ends after ``most`` or without
    gain. The choice for a smaller ``most`` is the first ranks of this one. One shuffle, by
    segment; a segment's candidates are bounded by its hooks times the index's cap.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        rows: list[tuple] = []
        for seg_id, part in whole_groups(batches, "seg_id"):
            number: dict = {}
            owners: dict[int, int] = {}
            weights: list[int] | None = None if weight is None else []
            for i, (manifest, hook) in enumerate(zip(part["manifest_id"].to_pylist(), part["hook"].to_pylist())):
                if hook not in number:
                    number[hook] = len(number)
                    if weights is not None:
                        weights.append(part[weight][i].as_py())
                owners[manifest] = owners.get(manifest, 0) | 1 << number[hook]
            rows += [(int(seg_id), rank + 1, m, s) for rank, (m, s) in enumerate(greedy(owners, weights, most))]
            if len(rows) >= 4096:
                yield _batch(rows)
                rows = []
        if rows:
            yield _batch(rows)

    columns = ["seg_id", "manifest_id", "hook", *([weight] if weight else [])]
    return fold(candidates.select(*columns), "seg_id", ("manifest_id", "hook"), run, CHAMPIONS)


def choose_grid(candidates: DataFrame, bits: list[int], caps: list[int | None], most: int, shared: dict[int, DataFrame] | None = None) -> DataFrame:
    """(seg_id, manifest_id, code): ``choose_champions`` for every rate and cap in one shuffle.

    candidates: (seg_id, manifest_id, hook, zeros, recency), with the leading zero bits of the
    hook. A manifest stands once for a segment; its ranks, 0 for none, are the digits of the code to
    the base most + 1, of the first rate and cap the lowest, caps running faster.

    shared: ``shared_chunks`` of the hooks of each rate, each weighing one. Then no cap needs no
    candidates: the choice among all earlier segments makes no pairs for a common hook.
    """
    grid, base, listed = [(n, cap) for n in bits for cap in caps], most + 1, shared is None
    if base ** len(grid) > 1 << 62:
        raise ValueError("too many configurations for one code")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        rows: list[tuple] = []
        for seg_id, part in whole_groups(batches, "seg_id"):
            entries = list(zip(*(part[c].to_pylist() for c in ("manifest_id", "hook", "zeros", "recency"))))
            codes: dict[int, int] = {}
            for at, (n, cap) in enumerate(grid):
                if cap is None and not listed:
                    continue
                number: dict = {}
                owners: dict[int, int] = {}
                for manifest, hook, zeros, recency in entries:
                    if zeros >= n and (cap is None or recency <= cap):
                        owners[manifest] = owners.get(manifest, 0) | 1 << number.setdefault(hook, len(number))
                for rank, (m, _) in enumerate(greedy(owners, None, most)):
                    codes[m] = codes.get(m, 0) + (rank + 1) * base**at
            rows += [(int(seg_id), m, code) for m, code in codes.items()]
            if len(rows) >= 4096:
                yield batch(rows)
                rows = []
        if rows:
            yield batch(rows)

    def batch(rows: list[tuple]) -> pa.RecordBatch:
        return pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in zip(*rows)], names=["seg_id", "manifest_id", "code"])

    plain = candidates.select("seg_id", "manifest_id", "hook", "zeros", "recency")
    chosen = fold(plain, "seg_id", ("manifest_id", "hook"), run, "seg_id long, manifest_id long, code long")
    if listed:
        return chosen
    for at, (n, cap) in enumerate(grid):
        if cap is None:
            chosen = chosen.unionByName(near_best(shared[n], most).select("seg_id", "manifest_id", (F.col("rank") * F.lit(base**at).cast("long")).alias("code")))
    return chosen.groupBy("seg_id", "manifest_id").agg(F.sum("code").alias("code"))


def ranks_of(code: int, configurations: int, most: int) -> list[int]:
    """The ranks in a code of ``choose_grid``, by configuration."""
    return [code // (most + 1) ** at % (most + 1) for at in range(configurations)]


def _batch(rows: list[tuple]) -> pa.RecordBatch:
    kinds = (pa.int64(), pa.int32(), pa.int64(), pa.int64())
    return pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*rows), kinds)], names=["seg_id", "rank", "manifest_id", "score"])


def choose_champions_rounds(candidates: DataFrame, most: int, carry_previous: bool = False, seg_hooks: DataFrame | None = None, stride: int = 1 << 32) -> DataFrame:
    """The same choice, one rank of all segments per round, with (…, loaded).

    With ``carry_previous`` a segment that chooses its i-th champion also gets the i-th
    champion of the segment before it in its stream, unless it is the same or already had:
    a manifest still in memory. It covers every hook of the segment that it really holds
    (``seg_hooks``), has loaded = false and no score.
    """
    from segdedup.sources.tables import checkpointed

    open_ = checkpointed(candidates.select("seg_id", "manifest_id", "hook").distinct())
    done = None
    for rank in range(1, most + 1):
        scores = open_.groupBy("seg_id", "manifest_id").agg(F.count("*").alias("score"))
        best = scores.groupBy("seg_id").agg(F.max(F.struct("score", "manifest_id")).alias("b"))
        chosen = best.select("seg_id", F.lit(rank).alias("rank"), F.col("b.manifest_id").alias("manifest_id"), F.col("b.score").alias("score"), F.lit(True).alias("loaded"))
        if carry_previous:
            before = chosen.select((F.col("seg_id") + 1).alias("seg_id"), F.col("manifest_id").alias("carried"))
            carried = chosen.join(before, "seg_id").where("carried < seg_id and carried != manifest_id").where(F.col("seg_id") % stride != 0)
            carried = carried.select("seg_id", F.lit(rank).alias("rank"), F.col("carried").alias("manifest_id"), F.lit(0).cast("long").alias("score"), F.lit(False).alias("loaded"))
            if done is not None:
                carried = carried.join(done.select("seg_id", "manifest_id"), ["seg_id", "manifest_id"], "left_anti").select(*chosen.columns)
            chosen = chosen.unionByName(carried)
        chosen = checkpointed(chosen)
        if chosen.isEmpty():
            break
        done = chosen if done is None else done.unionByName(chosen)
        seen = open_.join(chosen.where("loaded").select("seg_id", "manifest_id"), ["seg_id", "manifest_id"]).select("seg_id", "hook")
        if carry_previous:
            inside = chosen.where("not loaded").select("seg_id", "manifest_id").join(seg_hooks.select(F.col("seg_id").alias("manifest_id"), "hook"), "manifest_id").select("seg_id", "hook")
            seen = seen.unionByName(inside)
        open_ = checkpointed(open_.join(seen.distinct(), ["seg_id", "hook"], "left_anti").select("seg_id", "manifest_id", "hook"))
    if done is None:
        return candidates.select("seg_id", F.lit(0).alias("rank"), "manifest_id", F.lit(0).cast("long").alias("score"), F.lit(True).alias("loaded")).limit(0)
    return done


def choose_topk(candidates: DataFrame, most: int) -> DataFrame:
    """The manifests with most hooks in common, without regard to what the others cover."""
    scores = candidates.groupBy("seg_id", "manifest_id").agg(F.count_distinct("hook").alias("score"))
    best = Window.partitionBy("seg_id").orderBy(F.desc("score"), F.desc("manifest_id"))
    return scores.withColumn("rank", F.row_number().over(best)).where(F.col("rank") <= most).select("seg_id", "rank", "manifest_id", "score")
