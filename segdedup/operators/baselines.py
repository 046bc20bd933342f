"""What the method is compared with: exact indexes, joins, Bloom filter with paged index, near-best choice."""

from __future__ import annotations

from collections import OrderedDict
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from segdedup.functions.hashing import leading
from segdedup.operators.folds import fold
from segdedup.operators.near_best import near_best, shared_chunks

STREAM_STRIDE = 1 << 40


def chunk_order() -> F.Column:
    """Place of a chunk in the whole store, from its stream and number."""
    return F.col("stream_seq").cast("long") * STREAM_STRIDE + F.col("chunk_no")


def first_seen(chunks: DataFrame) -> DataFrame:
    """(hash, first, len): the full index, one entry per distinct chunk."""
    return chunks.groupBy("hash").agg(F.min(chunk_order()).alias("first"), F.first("len").alias("len"))


def exact_dedup(chunks: DataFrame) -> DataFrame:
    """Totals of removing every duplicate chunk: summed per hash first, so a hot chunk costs a row per task."""
    per_hash = chunks.groupBy("hash").agg(F.count("*").alias("n"), F.sum("len").alias("bytes"), F.min("len").alias("len"))
    return per_hash.agg(F.sum("n").alias("n_chunks"), F.count("*").alias("n_unique"), F.sum("bytes").alias("original_bytes"), F.sum("len").alias("unique_bytes")).withColumn("exact_df", F.round(F.col("original_bytes") / F.col("unique_bytes"), 6))


def batch_join_dedup(new: DataFrame, store: DataFrame) -> DataFrame:
    """Out of line: the distinct chunks of a batch that the store lacks, by a hash join."""
    return new.select("hash", "len").distinct().join(store.select("hash").distinct(), "hash", "left_anti")


def file_dedup(docs: DataFrame) -> DataFrame:
    """Files, distinct files and the dedup factor of whole files."""
    per_file = docs.where("text is not null").groupBy(F.sha1(F.encode("text", "UTF-8")).alias("digest")).agg(F.count("*").alias("n"), F.min(F.octet_length("text")).alias("bytes"))
    return per_file.agg(F.sum("n").alias("n_files"), F.count("*").alias("n_distinct"), F.round(F.sum(F.col("n") * F.col("bytes")) / F.sum("bytes"), 6).alias("file_df"))


def oracle_greedy(seg_chunks: DataFrame, most: int, gain: str = "bytes") -> DataFrame:
    """Champions by largest further dedup over all chunks, with full knowledge of every earlier segment.

    No pair of segments is made for a hash of many segments, see ``near_best``.
    """
    return near_best(shared_chunks(seg_chunks, gain).persist(), most).select("seg_id", "rank", "manifest_id", "score")


# ----------------------------------------------------------------- Bloom filter


def bloom_positions(hash_: F.Column, bits: int, probes: int) -> F.Column:
    """Bit places of a hash: slices of 32 bits of it, modulo the size."""
    return F.array(*(leading(F.substring(hash_, 1 + 4 * i, 4)) % bits for i in range(probes)))


def bloom_build(hashes: DataFrame, bits: int, probes: int = 4) -> DataFrame:
    """(bucket, bitmap): the filter as rows of 4 KB pages of bits."""
    places = hashes.select(F.explode(bloom_positions(F.col("hash"), bits, probes)).alias("at"))
    return places.groupBy(F.bitmap_bucket_number(F.col("at") + 1).alias("bucket")).agg(F.bitmap_construct_agg(F.bitmap_bit_position(F.col("at") + 1)).alias("bitmap"))


def bloom_test(hashes: DataFrame, bloom: DataFrame, bits: int, probes: int = 4) -> DataFrame:
    """(hash, maybe): false means surely not in the filter."""
    asked = hashes.select("hash").distinct().select("hash", F.explode(bloom_positions(F.col("hash"), bits, probes)).alias("at"))
    asked = asked.select("hash", F.bitmap_bucket_number(F.col("at") + 1).alias("bucket"), F.bitmap_bit_position(F.col("at") + 1).alias("bit"))
    byte = F.conv(F.hex(F.substring(F.col("bitmap"), (F.col("bit") / 8).cast("int") + 1, F.lit(1))), 16, 10).cast("int")
    set_ = F.getbit(byte, (F.col("bit") % 8).cast("int")) == 1
    return asked.join(bloom, "bucket", "left").groupBy("hash").agg(F.min(F.coalesce(set_, F.lit(False))).alias("maybe"))


def bloom_asof(chunks: DataFrame, bits: int, probes: int = 4) -> DataFrame:
    """(hash, first, false_positive): what the filter said of each distinct chunk when it came first.

    A bit is set by the earliest chunk that has it, so a new chunk was falsely called known if
    all its bits were set earlier: the whole history at once, exactly.
    """
    firsts = first_seen(chunks).select("hash", "first")
    places = firsts.select("hash", "first", F.explode(F.array_distinct(bloom_positions(F.col("hash"), bits, probes))).alias("at"))
    since = places.groupBy("at").agg(F.min("first").alias("since"))
    return places.join(since, "at").groupBy("hash", "first").agg(F.min((F.col("since") < F.col("first")).cast("int")).alias("known")).select("hash", "first", (F.col("known") == 1).alias("false_positive"))


def attach_home(chunks: DataFrame, packed: DataFrame, bloom: DataFrame) -> DataFrame:
    """(place, hash_no, home, fresh, maybe): each chunk with the container of its first copy and the filter's answer."""
    homes = packed.select("hash", F.col("container_id").alias("home"))
    rows = chunks.select(chunk_order().alias("place"), "hash").join(homes, "hash").join(bloom, "hash")
    return rows.select("place", F.xxhash64("hash").alias("hash_no"), "home", (F.col("place") == F.col("first")).alias("fresh"), ((F.col("place") != F.col("first")) | F.col("false_positive")).alias("maybe"))


def bloom_paged_sim(rows: DataFrame, cache_containers: int) -> DataFrame:
    """Counters of the filter, the cache of container indexes and the paged full index.

    rows: ``attach_home``, narrow, in store order in one pass (the cache is one object); a
    column ``lane`` runs lanes side by side. A chunk that the filter knows is looked for in the
    cached container indexes; failing that the full index is consulted, and the container that
    holds the chunk, if any, is paged in.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        cache: OrderedDict[int, None] = OrderedDict()
        n = dict.fromkeys(("chunks", "negatives", "false_positives", "cache_hits", "index_lookups", "pages"), 0)
        last = None
        for batch in batches:
            for place, home, fresh, maybe in zip(*(batch.column(c).to_pylist() for c in ("place", "home", "fresh", "maybe"))):
                if last is not None and place <= last:
                    raise ValueError("rows out of order")
                last = place
                n["chunks"] += 1
                if not maybe:
                    n["negatives"] += 1
                elif fresh:
                    n["false_positives"] += 1
                    n["index_lookups"] += 1
                elif home in cache:
                    n["cache_hits"] += 1
                    cache.move_to_end(home)
                else:
                    n["index_lookups"] += 1
                    n["pages"] += 1
                    cache[home] = None
                    if len(cache) > cache_containers:
                        cache.popitem(last=False)
        if last is not None:
            yield pa.RecordBatch.from_arrays([pa.array([v], pa.int64()) for v in n.values()], names=[f"n_{k}" for k in n])

    schema = ", ".join(f"n_{k} long" for k in ("chunks", "negatives", "false_positives", "cache_hits", "index_lookups", "pages"))
    return fold(rows.withColumn("lane", F.lit(0)).select("lane", "place", "home", "fresh", "maybe"), "lane", ("place",), run, schema)


def next_of(chunks: DataFrame) -> DataFrame:
    """(hash, next): each chunk with the one after it in its stream."""
    place = Window.partitionBy("stream_seq").orderBy("chunk_no")
    return chunks.select("stream_seq", "chunk_no", "hash", F.lead("hash").over(place).alias("next"))
