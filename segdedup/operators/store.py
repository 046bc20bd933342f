"""Containers, manifests, restoring, and what deletion leaves behind."""

from __future__ import annotations

import hashlib
import zlib
from bisect import bisect_right
from collections import OrderedDict
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from segdedup.operators.folds import fold, runs

STRIDE = 1 << 32


def pack_containers(new_chunks: DataFrame, capacity: int) -> DataFrame:
    """(stream_seq, chunk_no, seg_id, hash, len, container_id, off): one open container per stream.

    new_chunks: (stream_seq, chunk_no, seg_id, hash, len). A chunk that does not fit closes the
    container; one larger than a container stands alone.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        stream = None
        for key, part in runs(batches, "stream_seq"):
            if key != stream:
                stream, number, used = key, 0, 0
            ids, offs = [], []
            for n in part.column("len").to_pylist():
                if used and used + n > capacity:
                    number, used = number + 1, 0
                ids.append(int(stream) * STRIDE + number)
                offs.append(used)
                used += n
            yield pa.RecordBatch.from_arrays([*part.columns, pa.array(ids, pa.int64()), pa.array(offs, pa.int64())], names=[*part.schema.names, "container_id", "off"])

    plain = new_chunks.select("stream_seq", "chunk_no", "seg_id", "hash", "len")
    return fold(plain, "stream_seq", ("chunk_no",), run, "stream_seq int, chunk_no long, seg_id long, hash binary, len int, container_id long, off long")


def manifest_rows(decisions: DataFrame, homes: DataFrame | None, packed: DataFrame, *more: str) -> DataFrame:
    """(seg_id, pos, hash, len, container_id, off, more columns): where each chunk of a segment is stored; homes None: ``decisions`` has them."""
    place = packed.select(F.col("seg_id").alias("home"), "hash", "container_id", "off")
    rows = decisions.select("seg_id", "pos", "hash", "len", "home", *more) if homes is None else decisions.select("seg_id", "pos", "hash", "len", *more).join(homes, ["seg_id", "hash"])
    return rows.join(place, ["home", "hash"]).select("seg_id", "pos", "hash", "len", "container_id", "off", *more)


def manifests(rows: DataFrame) -> DataFrame:
    """One row per segment; a segment's entries are bounded by the largest segment."""
    entry = F.struct("pos", "hash", "container_id", "off", "len")
    return rows.groupBy("seg_id").agg(F.transform(F.sort_array(F.collect_list(entry)), lambda e: F.struct(e["hash"].alias("hash"), e["container_id"].alias("container_id"), e["off"].cast("int").alias("off"), e["len"].alias("len"))).alias("entries"))


def container_bytes(packed: DataFrame, payloads: DataFrame) -> DataFrame:
    """(container_id, data): the stored bytes; payloads: (stream_seq, chunk_no, payload)."""
    joined = packed.join(payloads.select("stream_seq", "chunk_no", "payload"), ["stream_seq", "chunk_no"])
    ordered = F.sort_array(F.collect_list(F.struct("off", "payload")))
    return joined.groupBy("container_id").agg(F.aggregate(ordered, F.lit(b""), lambda a, x: F.concat(a, x["payload"])).alias("data"))


def restore(rows: DataFrame, containers: DataFrame) -> DataFrame:
    """(seg_id, data): each segment put together from its manifest; containers: ``container_bytes``."""
    pieces = rows.join(containers, "container_id").select("seg_id", "pos", F.substring(F.col("data"), F.col("off").cast("int") + 1, F.col("len")).alias("piece"))
    ordered = F.sort_array(F.collect_list(F.struct("pos", "piece")))
    return pieces.groupBy("seg_id").agg(F.aggregate(ordered, F.lit(b""), lambda a, x: F.concat(a, x["piece"])).alias("data"))


#: In place of a file_no that is null, and of the file of bytes that no file of their stream accounts for.
NO_FILE, EXTRA = -(1 << 63), -(1 << 63) + 1
RECIPES = "file_no long, stream_seq int, at long, container_id long, off long, len long, fresh boolean"


def file_key() -> F.Column:
    return F.coalesce(F.col("file_no"), F.lit(NO_FILE)).cast("long").alias("file_no")


def file_recipes(rows: DataFrame, files: DataFrame) -> DataFrame:
    """(file_no, stream_seq, at, container_id, off, len, fresh): the files of each stream as runs of stored bytes, from their places ``at``.

    rows: ``manifest_rows`` with stream_seq and verdict; files: (stream_seq, file_no, n_bytes). A
    stream's chunks in order are its files in order; a chunk may reach over a file's end. What the
    stream's own new chunks stored is fresh. Memory holds a batch and the places of a stream's files.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        stream = None
        for key, part in runs(batches, "stream_seq"):
            if key != stream:
                stream, done, names, sizes, starts = int(key), 0, [], [], None
            n = int(np.searchsorted(part.column("kind").to_numpy(), 1))
            seg, size, container, off, fresh = (part.column(c).to_numpy(zero_copy_only=False) for c in ("seg_id", "len", "container_id", "off", "fresh"))
            names.append(seg[:n])
            sizes.append(size[:n])
            if n == part.num_rows:
                continue
            if starts is None:
                files_, lengths = np.concatenate(names), np.concatenate(sizes)
                starts = np.cumsum(lengths) - lengths
                if not len(starts):
                    files_, starts = np.array([EXTRA]), np.array([0])
            size, container, off, fresh = size[n:], container[n:], off[n:], fresh[n:]
            begin = done + np.cumsum(size) - size
            done = int(begin[-1] + size[-1])
            cuts = np.union1d(begin, starts[(starts > begin[0]) & (starts < done)])
            c, f = np.searchsorted(begin, cuts, "right") - 1, np.searchsorted(starts, cuts, "right") - 1
            n_bytes = np.append(cuts[1:], done) - cuts
            container, off, fresh = container[c], off[c] + cuts - begin[c], fresh[c]
            first = np.flatnonzero(np.append(True, (f[1:] != f[:-1]) | (container[1:] != container[:-1]) | (fresh[1:] != fresh[:-1]) | (off[1:] != off[:-1] + n_bytes[:-1])))
            out = (files_[f[first]], np.full(len(first), stream, np.int32), (cuts - starts[f])[first], container[first], off[first], np.add.reduceat(n_bytes, first), fresh[first])
            yield pa.RecordBatch.from_arrays([pa.array(x) for x in out], names=[x.split()[0] for x in RECIPES.split(", ")])

    zero, no = F.lit(0).cast("long"), F.lit(False)
    sizes = files.select("stream_seq", F.lit(0).alias("kind"), F.col("file_no").alias("seg_id"), F.lit(0).alias("pos"), F.col("n_bytes").alias("len"), zero.alias("container_id"), zero.alias("off"), no.alias("fresh"))
    chunks = rows.select("stream_seq", F.lit(1).alias("kind"), "seg_id", "pos", F.col("len").cast("long").alias("len"), "container_id", "off", (F.col("verdict") == "new").alias("fresh"))
    return fold(sizes.unionByName(chunks), "stream_seq", ("kind", "seg_id", "pos"), run, RECIPES)


def stores(recipes: DataFrame) -> DataFrame:
    """(file_no, stores): what of a file, in all its streams, was new to the store, and where it lies there."""
    return recipes.where("fresh").groupBy("file_no").agg(F.collect_list(F.struct("stream_seq", "at", "container_id", "off", "len")).alias("stores"))


PARTS = "container_id long, off long, len long, data binary"


def stored_parts(files: DataFrame) -> DataFrame:
    """(container_id, off, len, data): compressed parts of containers, from files (payload, stores) beside ``stores``."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            rows = []
            for payload, parts in zip(batch.column("payload").to_pylist(), batch.column("stores").to_pylist()):
                rows += [(x["container_id"], x["off"], x["len"], _packed(payload[x["at"] : x["at"] + x["len"]])) for x in parts]
            yield _rows(rows, PARTS)

    return files.select("payload", "stores").mapInArrow(run, PARTS)


RESTORED = "stream_seq int, file_no long, n_bytes long, digest binary"


def restore_files(recipes: DataFrame, parts: DataFrame, keep: Callable[[DataFrame], DataFrame] = lambda df: df) -> DataFrame:
    """(stream_seq, file_no, n_bytes, digest): each file put together from containers, by length and SHA-256.

    recipes: ``file_recipes``; parts: ``stored_parts``. A container is put together from its parts and
    gives each file_no the bytes that its files of all streams need, once; they meet the recipes by file_no.
    keep: may store those bytes first, so that the parts need not lie on disk beside them twice.
    """
    wants = "file_no long, kind int, first long, second long, container_id long, off long, len long, data binary"

    def serve(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        container = want = None
        out: list[tuple] = []

        def close() -> None:
            if want is None:
                return
            name, start, end = want
            if end > len(data):
                raise ValueError("a container lacks bytes that a manifest names")
            out.append((name, 0, int(container), start, None, None, end - start, _packed(bytes(data[start:end]))))

        for key, part in runs(batches, "container_id"):
            if key != container:
                close()
                container, want, data = key, None, bytearray()
            for kind, name, off, n, piece in zip(*(part.column(c).to_pylist() for c in ("kind", "file_no", "off", "len", "data"))):
                if kind == 0:
                    if off != len(data):
                        raise ValueError("the parts of a container leave a gap or overlap")
                    data += _unpacked(piece, n)
                elif want is not None and want[0] == name and off <= want[2]:
                    want = (name, want[1], max(want[2], off + n))
                else:
                    close()
                    want = (name, off, off + n)
            if len(out) > 1000:
                yield _rows(out, wants)
                out = []
        close()
        if out:
            yield _rows(out, wants)

    def restore_(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        file = stream = None
        out: list[tuple] = []

        def close() -> None:
            if stream is not None:
                out.append((stream, int(file), n_bytes, digest.digest()))

        for key, part in runs(batches, "file_no"):
            if file is None or key != file:
                close()
                file, stream, held = key, None, {}
            for kind, first, second, container, off, n, piece in zip(*(part.column(c).to_pylist() for c in ("kind", "first", "second", "container_id", "off", "len", "data"))):
                if kind == 0:
                    offs, blobs = held.setdefault(first, ([], []))
                    offs.append(second)
                    blobs.append(_unpacked(piece, n))
                    continue
                if first != stream:
                    close()
                    stream, n_bytes, digest = first, 0, hashlib.sha256()
                if second != n_bytes:
                    raise ValueError("a file's recipe leaves a gap or overlaps")
                offs, blobs = held[container]
                i = bisect_right(offs, off) - 1
                piece = blobs[i][off - offs[i] : off - offs[i] + n]
                digest.update(piece)
                n_bytes += len(piece)
            if len(out) > 1000:
                yield _rows(out, RESTORED)
                out = []
        close()
        if out:
            yield _rows(out, RESTORED)

    zero, nothing = F.lit(0).cast("long"), F.lit(None).cast("binary").alias("data")
    asked = recipes.select("container_id", F.lit(1).alias("kind"), "file_no", "off", "len").distinct().withColumn("data", nothing)
    served = fold(parts.select("container_id", F.lit(0).alias("kind"), zero.alias("file_no"), "off", "len", "data").unionByName(asked), "container_id", ("kind", "file_no", "off"), serve, wants)
    lists = recipes.select("file_no", F.lit(1).alias("kind"), F.col("stream_seq").cast("long").alias("first"), F.col("at").alias("second"), "container_id", "off", "len", nothing)
    return fold(keep(served).unionByName(lists), "file_no", ("kind", "first", "second"), restore_, RESTORED)


def _packed(data: bytes) -> bytes:
    return pa.compress(data, "zstd", asbytes=True)


def _unpacked(data: bytes, size: int) -> bytes:
    return pa.decompress(data, size, "zstd", asbytes=True)


def _rows(rows: list[tuple], schema: str) -> pa.RecordBatch:
    kinds = {"int": pa.int32(), "long": pa.int64(), "binary": pa.binary()}
    fields = [x.split() for x in schema.split(", ")]
    return pa.RecordBatch.from_arrays([pa.array(c, kinds[k]) for c, (_, k) in zip(list(zip(*rows)) or [()] * len(fields), fields)], names=[n for n, _ in fields])


def restore_spread(rows: DataFrame) -> DataFrame:
    """Distinct containers that restoring a stream touches per MB."""
    stream = F.floor(F.col("seg_id") / STRIDE).cast("int").alias("stream_seq")
    return rows.groupBy(stream).agg(F.count_distinct("container_id").alias("containers"), F.sum("len").alias("bytes")).select("stream_seq", "containers", "bytes", F.round(F.col("containers") / (F.col("bytes") / F.lit(float(1 << 20))), 6).alias("containers_per_mb"))


def retire(rows: DataFrame, streams: list[int]) -> DataFrame:
    """The manifest rows that live on once the streams are deleted."""
    return rows.where(~F.floor(F.col("seg_id") / STRIDE).isin(streams))


def gc_report(packed: DataFrame, live: DataFrame) -> DataFrame:
    """(container_id, total_bytes, live_bytes, use): what live manifests still need of each container."""
    needed = live.select("container_id", "off").distinct().withColumn("live", F.lit(True))
    joined = packed.join(needed, ["container_id", "off"], "left")
    total = joined.groupBy("container_id").agg(F.sum("len").alias("total_bytes"), F.sum(F.when(F.col("live"), F.col("len")).otherwise(0)).alias("live_bytes"))
    return total.withColumn("use", F.round(F.col("live_bytes") / F.col("total_bytes"), 6))


def compact_plan(report: DataFrame, threshold: float = 0.5) -> DataFrame:
    """Containers to merge or drop: those in use by less than the threshold."""
    return report.where(F.col("use") < threshold).withColumn("action", F.when(F.col("live_bytes") == 0, "drop").otherwise("merge"))


def simulate_lru(champions: DataFrame, size: int) -> DataFrame:
    """(lane, n_asked, n_hits, n_loads): a cache of recently loaded manifests, champions in store order.

    One cache for the whole store is one ordered pass over narrow rows; a column ``lane``
    gives each lane a cache of its own, and the passes run side by side.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        lane, cache, asked, hits, out = None, OrderedDict(), 0, 0, []
        for key, part in runs(batches, "lane"):
            if key != lane:
                if lane is not None:
                    out.append((int(lane), asked, hits, asked - hits))
                lane, cache, asked, hits = key, OrderedDict(), 0, 0
            for manifest in part.column("manifest_id").to_pylist():
                asked += 1
                if manifest in cache:
                    hits += 1
                    cache.move_to_end(manifest)
                else:
                    cache[manifest] = None
                    if len(cache) > size:
                        cache.popitem(last=False)
        if lane is not None:
            out.append((int(lane), asked, hits, asked - hits))
        columns = list(zip(*out)) or [()] * 4
        yield pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in columns], names=["lane", "n_asked", "n_hits", "n_loads"])

    rows = champions if "lane" in champions.columns else champions.withColumn("lane", F.lit(0))
    return fold(rows.select(F.col("lane").cast("long").alias("lane"), "seg_id", "rank", "manifest_id"), "lane", ("seg_id", "rank"), run, "lane long, n_asked long, n_hits long, n_loads long")


def packed_lengths(chunks: DataFrame, level: int = 6) -> DataFrame:
    """(stream_seq, chunk_no, packed_len) of (stream_seq, chunk_no, payload): each chunk compressed by itself, nothing moves."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            sizes = [len(zlib.compress(p.as_py() or b"", level)) for p in batch.column("payload")]
            yield pa.RecordBatch.from_arrays([batch.column("stream_seq"), batch.column("chunk_no"), pa.array(sizes, pa.int32())], names=["stream_seq", "chunk_no", "packed_len"])

    return chunks.select("stream_seq", "chunk_no", "payload").mapInArrow(run, "stream_seq int, chunk_no long, packed_len int")


def compression_factor(chunks: DataFrame, level: int = 6, group: int = 1) -> DataFrame:
    """Bytes before and after local compression of chunks, ``group`` consecutive ones at a time."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            parts = batch.column("payload").to_pylist()
            joined = [b"".join(parts[i : i + group]) for i in range(0, len(parts), group)]
            yield pa.RecordBatch.from_arrays([pa.array([len(j) for j in joined], pa.int64()), pa.array([len(zlib.compress(j, level)) for j in joined], pa.int64())], names=["before", "after"])

    rows = chunks.select("stream_seq", "chunk_no", "payload").repartition("stream_seq").sortWithinPartitions("stream_seq", "chunk_no").select("payload")
    return rows.mapInArrow(run, "before long, after long").agg(F.sum("before").alias("raw_bytes"), F.sum("after").alias("compressed_bytes")).withColumn("factor", F.round(F.col("raw_bytes") / F.col("compressed_bytes"), 6))
