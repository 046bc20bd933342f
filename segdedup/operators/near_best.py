"""The near-best choice: champions by largest further dedup over all chunks, with full knowledge of every earlier segment."""

from __future__ import annotations

from array import array
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from segdedup.operators.folds import fold, runs
from segdedup.operators.segmentation import STREAM_STRIDE

#: A hash of at most so many segments is listed with the earlier ones of them at each of them; a common one never is.
FEW = 64
#: Blocks of consecutive segments that choose side by side, and the least segments of one.
BLOCKS, LEAST_BLOCK = 24, 1024
#: Numbers of chunks, of distinct hashes, and of distinct chunks of segments, in place of a seg_id, and the bytes of each.
CHUNKS, HASHES, OWN = -1, -2, -3
CHUNK_BYTES, HASH_BYTES, OWN_BYTES = -4, -5, -6
SHARED = "seg_id long, hash binary, weight long, earlier array<long>"
NEAR_BEST = "seg_id long, rank int, manifest_id long, score long, n long"


def no_list(kind: str) -> Column:
    """An empty array: after each row Spark's Arrow writer goes again over all nulls in a row of a column of arrays."""
    return F.array().cast(kind)


def shared_chunks(seg_chunks: DataFrame, gain: str = "bytes") -> DataFrame:
    """(seg_id, hash, weight, earlier): a row for each distinct chunk of a segment that an earlier one has, in one pass by hash.

    A hash of few segments comes without itself and with its earlier segments, a common one with
    itself alone, at its first segment too. Six further rows a batch hold counts and bytes as weights.
    """
    types = [(x.split()[0], t) for x, t in zip(SHARED.split(", "), (pa.int64(), pa.binary(), pa.int64(), pa.list_(pa.int64())))]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        hash_, weight, held, common = None, 0, [], False
        rows: list[tuple] = []

        def close() -> None:
            if not common:
                rows.extend((held[i], None, weight, held[:i]) for i in range(1, len(held)))

        def batch() -> pa.RecordBatch:
            return pa.RecordBatch.from_arrays([pa.array(c, t) for c, (_, t) in zip(zip(*rows), types)], names=[n for n, _ in types])

        for part in batches:
            n_hashes = n_own = b_hashes = b_own = 0
            for h, seg, size in zip(*(part.column(c).to_pylist() for c in ("hash", "seg_id", "len"))):
                if h != hash_:
                    close()
                    hash_, weight, held, common = h, size if gain == "bytes" else 1, [], False
                    n_hashes, b_hashes = n_hashes + 1, b_hashes + size
                elif seg == held[-1]:
                    continue
                n_own, b_own = n_own + 1, b_own + size
                if common:
                    rows.append((seg, h, weight, None))
                    held[-1] = seg
                else:
                    held.append(seg)
                    if len(held) > FEW:
                        rows.extend((s, h, weight, None) for s in held)
                        held, common = [seg], True
            counts = ((CHUNKS, part.num_rows), (HASHES, n_hashes), (OWN, n_own), (CHUNK_BYTES, int(part.column("len").to_numpy().sum(dtype=np.int64))), (HASH_BYTES, b_hashes), (OWN_BYTES, b_own))
            rows += [(key, None, n, None) for key, n in counts]
            yield batch()
            rows.clear()
        close()
        if rows:
            yield batch()

    return fold(seg_chunks.select("hash", "seg_id", "len"), "hash", ("seg_id",), run, SHARED)


class _Seen:
    """The sets of common hashes of the segments so far, each with the newest segment that has it.

    Of segments with equal sets the newest gains as much as the others and goes before them, so one of each set is weighed.
    """

    def __init__(self):
        self.numbers: dict[tuple, int] = {}
        self.sets: list[tuple] = []
        self.holders: dict[bytes, array] = {}
        self.last, self.gain = np.zeros(1024, np.int64), np.zeros(1024, np.int64)

    def note(self, hashes: tuple, seg: int) -> None:
        number = self.numbers.setdefault(hashes, len(self.sets))
        if number == len(self.sets):
            self.sets.append(hashes)
            if number == len(self.last):
                self.last, self.gain = (np.concatenate([x, np.zeros_like(x)]) for x in (self.last, self.gain))
            for h in hashes:
                self.holders.setdefault(h, array("q")).append(number)
        self.last[number] = seg

    def weigh(self, hashes: tuple, weights: list[int]) -> list[np.ndarray]:
        """The numbers of the sets with each of the hashes, after adding its weight to their gains.

        A segment with all of the hashes outdoes every older one of common hashes only.
        """
        number = self.numbers.get(hashes)
        since = -1 if number is None else int(self.last[number])
        out = []
        for h, weight in zip(hashes, weights):
            found = np.array(self.holders.get(h, ()), np.int64)
            found = found[self.last[found] >= since]
            self.gain[found] += weight
            out.append(found)
        return out


def _choose(seen: _Seen, held: dict[int, frozenset], few: dict[tuple, list[int]], hashes: tuple, weights: list[int], most: int) -> list[tuple[int, int, int]]:
    """(manifest, gain, chunks) chosen one at a time by largest gain, ties to the larger id.

    few: earlier segments -> weight and number of the chunks that just they have.
    """
    elements = [(w, n, earlier, None) for earlier, (w, n) in few.items()]
    gains: dict[int, int] = {}
    holds: dict[int, list[int]] = {}
    for at, (w, _, earlier, _) in enumerate(elements):
        for m in earlier:
            gains[m] = gains.get(m, 0) + w
            holds.setdefault(m, []).append(at)
    common: list[int] = []
    found = seen.weigh(hashes, weights) if hashes else []
    places = {h: i for i, h in enumerate(hashes)}
    having: list[list[int]] = [[] for _ in hashes]
    if hashes:
        for m in gains:
            for h in held.get(m, ()):
                if h in places:
                    having[places[h]].append(m)
        for i, w in enumerate(weights):
            common.append(len(elements))
            for m in having[i]:
                gains[m] += w
                holds[m].append(len(elements))
            elements.append((w, 1, having[i], i))
    near = np.concatenate(found) if found else np.zeros(0, np.int64)
    open_ = [True] * len(elements)
    out: list[tuple[int, int, int]] = []
    while len(out) < most:
        best, manifest = max(((g, m) for m, g in gains.items()), default=(0, -1))
        number = -1
        if len(near):
            gain = seen.gain[near]
            top = int(gain.max())
            if top >= best and top:
                tied = near[gain == top]
                at = int(tied[np.argmax(seen.last[tied])])
                if (top, int(seen.last[at])) > (best, manifest):
                    best, manifest, number = top, int(seen.last[at]), at
        if best <= 0:
            break
        gone = [common[places[h]] for h in seen.sets[number] if h in places] if number >= 0 else holds[manifest]
        count = 0
        for at in gone:
            if open_[at]:
                open_[at] = False
                w, n, earlier, place = elements[at]
                count += n
                for m in earlier:
                    gains[m] -= w
                if place is not None:
                    seen.gain[found[place]] -= w
        out.append((manifest, best, count))
    seen.gain[near] = 0
    return out


def near_best(shared: DataFrame, most: int) -> DataFrame:
    """(seg_id, rank, manifest_id, score, n): up to ``most`` champions of each segment, with the weight and number of chunks that each adds.

    shared: ``shared_chunks``, kept by the caller. Segments go in store order in blocks. Chunks
    of few segments name the earlier ones they are in. For common chunks a block gets each
    set of them that stands in a segment once, with the newest segment before the block, and the
    sets of those segments that are named; so no pair of segments is made for a common chunk.
    The choice for a smaller ``most`` is the first ranks of this one.
    """
    spark, real = shared.sparkSession, shared.where("seg_id >= 0")
    number = (F.col("seg_id") % STREAM_STRIDE).alias("number")
    stream = F.floor(F.col("seg_id") / STREAM_STRIDE).alias("stream")
    streams = sorted(tuple(r) for r in real.select(stream, number).groupBy("stream").agg(F.max("number") + 1).collect())
    at, starts = 0, []
    for key, n in streams:
        starts.append((key, at))
        at += n
    size = max(LEAST_BLOCK, -(-at // BLOCKS))
    where = F.broadcast(spark.createDataFrame(starts, "stream long, start long"))

    def placed(df: DataFrame) -> DataFrame:
        return df.withColumn("stream", stream).join(where, "stream").withColumn("number", F.col("start") + number).withColumn("block", F.floor(F.col("number") / size).cast("int")).drop("stream", "start")

    sets = placed(real.where("hash is not null").groupBy("seg_id").agg(F.sort_array(F.collect_list("hash")).alias("hashes")))
    upto = F.coalesce(F.lead("block").over(Window.partitionBy("hashes").orderBy("block")), F.lit(at // size))
    last = sets.groupBy("hashes", "block").agg(F.max("seg_id").alias("seg_id")).withColumn("upto", upto).where("upto > block")
    last = last.select(F.explode(F.sequence(F.col("block") + 1, F.col("upto"))).alias("block"), F.lit(0).alias("kind"), "seg_id", "hashes")
    named = placed(real.where("earlier is not null")).select("block", F.explode("earlier").alias("seg_id")).distinct()
    named = named.join(sets.select("seg_id", "hashes"), "seg_id").select("block", F.lit(1).alias("kind"), "seg_id", "hashes")
    nothing = [F.lit(None).cast(t).alias(n) for n, t in (("hash", "binary"), ("weight", "long"))] + [no_list("array<long>").alias("earlier")]
    own = placed(real).select("block", F.lit(2).alias("kind"), "seg_id", "number", no_list("array<binary>").alias("hashes"), "hash", "weight", F.coalesce("earlier", no_list("array<long>")).alias("earlier"))
    # one number to sort by, which Spark sorts by digits: the block, then its sets, then its segments in order
    rows = last.unionByName(named).select("*", F.lit(0).cast("long").alias("number"), *nothing).unionByName(own)
    rows = rows.withColumn("place", F.col("block") * F.lit(1 << 44) + F.when(F.col("kind") < 2, F.col("kind")).otherwise(2 + F.col("number"))).drop("number")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        block = seg = None
        out: list[tuple] = []

        def close() -> None:
            if seg is None:
                return
            pairs = sorted(common)
            hashes = tuple(h for h, _ in pairs)
            out.extend((seg, rank + 1, *x) for rank, x in enumerate(_choose(seen, held, few, hashes, [w for _, w in pairs], most)))
            if hashes:
                seen.note(hashes, seg)

        for key, part in runs(batches, "block"):
            if key != block:
                close()
                block, seg, seen, held = key, None, _Seen(), {}
            for kind, s, hashes, h, w, earlier in zip(*(part.column(c).to_pylist() for c in ("kind", "seg_id", "hashes", "hash", "weight", "earlier"))):
                if kind == 0:
                    seen.note(tuple(hashes), s)
                elif kind == 1:
                    held[s] = frozenset(hashes)
                else:
                    if s != seg:
                        close()
                        seg, few, common = s, {}, []
                    if h is not None:
                        common.append((h, w))
                    else:
                        entry = few.setdefault(tuple(earlier), [0, 0])
                        entry[0] += w
                        entry[1] += 1
            if out:
                yield _batch(out)
                out = []
        close()
        if out:
            yield _batch(out)

    return fold(rows, "block", ("place",), run, NEAR_BEST, lambda df, key, order: df.repartition(key).sortWithinPartitions(order))


def _batch(rows: list[tuple]) -> pa.RecordBatch:
    kinds = (pa.int64(), pa.int32(), pa.int64(), pa.int64(), pa.int64())
    return pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*rows), kinds)], names=[x.split()[0] for x in NEAR_BEST.split(", ")])


def totals(shared: DataFrame) -> tuple[int, int, int]:
    """Chunks, distinct hashes, distinct chunks of segments."""
    found = counted(shared)
    return tuple(found[x] for x in (CHUNKS, HASHES, OWN))


def counted(shared: DataFrame) -> dict[int, int]:
    """All counts and bytes that ``shared_chunks`` took on its way."""
    found = {r[0]: r[1] for r in shared.where("seg_id < 0").groupBy("seg_id").agg(F.sum("weight")).collect()}
    return {x: found.get(x, 0) for x in (CHUNKS, HASHES, OWN, CHUNK_BYTES, HASH_BYTES, OWN_BYTES)}
