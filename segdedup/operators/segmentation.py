"""Chunks to segments: by content landmarks or by a byte goal."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from segdedup.functions.hashing import landmark
from segdedup.operators.chunking import Cutter
from segdedup.operators.folds import check_order, fold, gathered, runs
from segdedup.spec import CutSpec

#: seg_id = stream_seq * this + seg_no: grows in store order without numbering all segments.
STREAM_STRIDE = 1 << 32
SEG_CHUNKS = "seg_id long, stream_seq int, seg_no int, pos int, chunk_no long, hash binary, len int, cut string"


class _Sorter:
    """Hands out rows with their segment as soon as its end is known."""

    def __init__(self):
        self.held: list[pa.RecordBatch] = []
        self.base = 0

    def out(self, stream: int, cuts: list[tuple[int, str]], number: int) -> Iterator[pa.RecordBatch]:
        if not cuts:
            return
        rows = pa.Table.from_batches(self.held)
        upto = cuts[-1][0] - self.base
        ends = np.array([c for c, _ in cuts]) - self.base
        sizes = np.diff(np.append(0, ends))
        segment = np.repeat(np.arange(number, number + len(cuts)), sizes)
        position = np.arange(upto) - np.repeat(np.append(0, ends[:-1]), sizes)
        done = rows.slice(0, upto).combine_chunks()
        columns = [
            pa.array(stream * STREAM_STRIDE + segment, pa.int64()), pa.array(np.full(upto, stream), pa.int32()), pa.array(segment, pa.int32()), pa.array(position, pa.int32()),
            done["chunk_no"], done["hash"], done["len"], pa.array(np.repeat([h for _, h in cuts], sizes), pa.string()),
        ]
        yield from pa.table(columns, names=[c.split()[0] for c in SEG_CHUNKS.split(", ")]).to_batches()
        self.held, self.base = rows.slice(upto).to_batches(), self.base + upto


def segment_variable(chunks: DataFrame, spec: CutSpec) -> DataFrame:
    """Segments that end before landmark chunks, within the spec's numbers of chunks.

    The landmarks are columns of the plan; Python only walks over their positions.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        stream, last = None, None

        def close() -> Iterator[pa.RecordBatch]:
            nothing = np.zeros(0, np.int64)
            yield from sorter.out(stream, cutter.feed(nothing, nothing, seen, True), number)

        for key, part in runs(batches, "stream_seq"):
            if key != stream:
                if stream is not None:
                    yield from close()
                stream, last, cutter, sorter, number, seen = int(key), None, Cutter(spec), _Sorter(), 0, 0
            last = check_order(part.column("chunk_no").to_numpy(), last)
            sorter.held.append(part)
            marks = [np.flatnonzero(part.column(c).to_numpy(zero_copy_only=False)) + seen for c in ("primary", "secondary")]
            seen += part.num_rows
            cuts = cutter.feed(*marks, seen - 1, False)
            yield from sorter.out(stream, cuts, number)
            number += len(cuts)
        if stream is not None:
            yield from close()

    marked = chunks.select("stream_seq", "chunk_no", "hash", "len", landmark(F.col("hash"), spec.primary).alias("primary"), landmark(F.col("hash"), spec.secondary).alias("secondary"))
    return fold(marked, "stream_seq", ("chunk_no",), run, SEG_CHUNKS, gathered)


def segment_fixed(chunks: DataFrame, goal: int) -> DataFrame:
    """Segments that end before the first chunk that would carry them over ``goal`` bytes.

    A chunk above the goal stands alone.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        stream, last = None, None
        for key, part in runs(batches, "stream_seq"):
            if key != stream:
                if stream is not None:
                    yield from sorter.out(stream, [(seen, "end")], number)
                stream, last, sorter, number, seen, size, start = int(key), None, _Sorter(), 0, 0, 0, 0
            last = check_order(part.column("chunk_no").to_numpy(), last)
            sorter.held.append(part)
            cuts = []
            for n in part.column("len").to_pylist():
                if size + n > goal and seen > start:
                    cuts.append((seen, "goal"))
                    start, size = seen, 0
                size += n
                seen += 1
            yield from sorter.out(stream, cuts, number)
            number += len(cuts)
        if stream is not None:
            yield from sorter.out(stream, [(seen, "end")], number)

    return fold(chunks.select("stream_seq", "chunk_no", "hash", "len"), "stream_seq", ("chunk_no",), run, SEG_CHUNKS, gathered)


def segments(seg_chunks: DataFrame) -> DataFrame:
    """One row per segment."""
    return seg_chunks.groupBy("seg_id").agg(F.min("stream_seq").alias("stream_seq"), F.min("seg_no").alias("seg_no"), F.count("*").cast("int").alias("n_chunks"), F.sum("len").alias("bytes"), F.min("cut").alias("cut"))


def boundary_overlap(a: DataFrame, b: DataFrame, within: tuple[str, ...] = ()) -> DataFrame:
    """For each segment of b the largest share of its bytes that one segment of a, equal in ``within``, holds: (seg_id, overlap)."""
    left = a.select(*within, F.col("seg_id").alias("other"), "hash").distinct()
    right = b.groupBy(*within, "seg_id", "hash").agg(F.sum("len").alias("len"))
    shared = right.join(left, [*within, "hash"]).groupBy("seg_id", "other").agg(F.sum("len").alias("shared")).groupBy("seg_id").agg(F.max("shared").alias("shared"))
    size = right.groupBy("seg_id").agg(F.sum("len").alias("bytes"))
    return size.join(shared, "seg_id", "left").select("seg_id", F.round(F.coalesce("shared", F.lit(0)) / F.col("bytes"), 6).alias("overlap"))
