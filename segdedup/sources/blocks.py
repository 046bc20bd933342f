"""Raw files as ordered blocks, and content-defined chunking of one stream by many tasks."""

from __future__ import annotations

import hashlib
import os
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

from segdedup.functions.hashing import WINDOW
from segdedup.operators.chunking import CHUNKS, Cutter, landmarks
from segdedup.operators.folds import check_order, fold, runs
from segdedup.spec import CutSpec

BLOCKS = "stream_seq int, block_no long, off long, before binary, payload binary, after binary, size long"


class _Range(InputPartition):
    def __init__(self, stream_seq: int, path: str, block_no: int, off: int, size: int):
        self.stream_seq, self.path, self.block_no, self.off, self.size = stream_seq, path, block_no, off, size


class _Reader(DataSourceReader):
    def __init__(self, options: dict):
        self.paths = [p for p in options["paths"].split("\n") if p]
        self.block, self.margin = int(options.get("block", 64 << 20)), int(options.get("margin", 16 << 10))

    def partitions(self):
        out = []
        for stream_seq, path in enumerate(self.paths):
            size = os.path.getsize(path)
            out += [_Range(stream_seq, path, i, off, size) for i, off in enumerate(range(0, max(size, 1), self.block))]
        return out

    def read(self, part):
        ahead = min(WINDOW, part.off)
        with open(part.path, "rb") as data:
            data.seek(part.off - ahead)
            whole = data.read(ahead + self.block + self.margin)
        body = whole[ahead:]
        yield part.stream_seq, part.block_no, part.off, whole[:ahead], body[: self.block], body[self.block :], part.size


class BackupBlocks(DataSource):
    """Format ``backup_blocks``: byte ranges of the files in option ``paths`` (one per line, each a stream).

    A row is one block with the bytes just before it (a fingerprint's window) and after it (as
    many as a chunk may reach over its end), so that blocks are cut without meeting each other.
    The files must lie where every executor sees them.
    """

    @classmethod
    def name(cls):
        return "backup_blocks"

    def schema(self):
        return BLOCKS

    def reader(self, schema):
        return _Reader(self.options)


def read_blocks(spark: SparkSession, paths: list[str], block: int = 64 << 20, margin: int = 16 << 10) -> DataFrame:
    spark.dataSource.register(BackupBlocks)
    return spark.read.format("backup_blocks").option("paths", "\n".join(paths)).option("block", block).option("margin", margin).load()


def cdc_chunk_blocks(blocks: DataFrame, spec: CutSpec) -> DataFrame:
    """The chunks of ``cdc_chunk``, with the heavy steps spread over the blocks of a stream.

    Fingerprints are computed block by block; one fold per stream walks over the landmark
    positions alone (one byte in ``secondary`` has one) and says where chunks start in each
    block; each block then cuts and hashes the chunks that start in it, reaching into the
    bytes after it. ``after`` must hold as many bytes as the largest chunk, or the rest.
    """

    def mark(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for i in range(batch.num_rows):
                row = batch.slice(i, 1)
                off, payload = row["off"][0].as_py(), np.frombuffer(row["payload"][0].as_py(), np.uint8)
                found = landmarks(payload, np.frombuffer(row["before"][0].as_py(), np.uint8), off, spec)
                end = pa.array([off + len(payload)], pa.int64())
                yield pa.RecordBatch.from_arrays([row["stream_seq"], row["block_no"], row["off"], end, row["size"], *(pa.array([x.astype("<i8").tobytes()], pa.binary()) for x in found)], names=["stream_seq", "block_no", "off", "end", "size", "primary", "secondary"])

    def walk(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        """Starts of chunks by block. A chunk's start is known when the one before it is cut."""
        stream = last = None
        for key, part in runs(batches, "stream_seq"):
            if key != stream:
                stream, last, cutter, number = key, None, Cutter(spec), 0
            last = check_order(part.column("block_no").to_numpy(), last)
            for i in range(part.num_rows):
                end, size = part["end"][i].as_py(), part["size"][i].as_py()
                marks = [np.frombuffer(part[c][i].as_py(), "<i8") for c in ("primary", "secondary")]
                before = cutter.start
                cuts = [c for c, _ in cutter.feed(*marks, end, end == size)]
                bounds = np.array([before, *cuts], "<i8")
                # all chunks that this block's landmarks have settled; they may start in earlier blocks
                if cuts:
                    yield pa.RecordBatch.from_arrays(
                        [pa.array([key], pa.int32()), pa.array([number], pa.int64()), pa.array([bounds.tobytes()], pa.binary())],
                        names=["stream_seq", "number", "bounds"],
                    )
                number += len(cuts)

    def by_block(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            rows = []
            for stream, number, bounds in zip(*(batch.column(c).to_pylist() for c in ("stream_seq", "number", "bounds"))):
                b = np.frombuffer(bounds, "<i8")
                rows += [(stream, number + i, int(x), int(y - x)) for i, (x, y) in enumerate(zip(b[:-1], b[1:]))]
            if rows:
                yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*rows), (pa.int32(), pa.int64(), pa.int64(), pa.int32()))], names=["stream_seq", "chunk_no", "start", "len"])

    def cut(key: tuple, left: pa.Table, right: pa.Table) -> pa.Table:
        out = []
        if left.num_rows:
            off = left["off"][0].as_py()
            whole = left["payload"][0].as_py() + left["after"][0].as_py()
            for number, start, n in zip(*(right[c].to_pylist() for c in ("chunk_no", "start", "len"))):
                piece = whole[start - off : start - off + n]
                if len(piece) != n:
                    raise ValueError("a block needs more of the bytes after it")
                out.append((key[0].as_py(), number, start, n, hashlib.sha1(piece).digest()))
        kinds = (pa.int32(), pa.int64(), pa.int64(), pa.int32(), pa.binary())
        return pa.table([pa.array(c, k) for c, k in zip(list(zip(*out)) or [()] * 5, kinds)], names=[c.split()[0] for c in CHUNKS.split(", ")])

    plain = blocks.select("stream_seq", "block_no", "off", "before", "payload", "size")
    marks = plain.mapInArrow(mark, "stream_seq int, block_no long, off long, end long, size long, primary binary, secondary binary")
    settled = fold(marks, "stream_seq", ("block_no",), walk, "stream_seq int, number long, bounds binary")
    starts = settled.mapInArrow(by_block, "stream_seq int, chunk_no long, start long, len int")
    # blocks have one width but for a stream's last, so a start tells its block
    width = blocks.agg(F.max(F.octet_length("payload"))).first()[0] or 1
    own = starts.withColumn("block_no", F.floor(F.col("start") / width)).select(F.col("stream_seq").alias("at_stream"), F.col("block_no").alias("at_block"), "chunk_no", "start", "len")
    return blocks.groupBy("stream_seq", "block_no").cogroup(own.groupBy("at_stream", "at_block")).applyInArrow(cut, CHUNKS)
