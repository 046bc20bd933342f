"""Streams to chunks: content-defined, fixed-length and record chunking."""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from segdedup.functions.hashing import WINDOW, chunk_hash, window_fp
from segdedup.spec import CutSpec

CHUNKS = "stream_seq int, chunk_no long, byte_off long, len int, hash binary"


class Cutter:
    """The cutting rule as a fold over landmark positions; one object per stream.

    Positions are where a cut may fall, counted from the stream's start. In reach of a piece
    (least to most units) the first primary position cuts; without one the last secondary,
    else the end of the reach. What is left at the end of the stream, if within reach, is one
    piece, even a short one. Memory holds the landmarks of one reach and of what was fed.
    """

    def __init__(self, spec: CutSpec):
        self.spec, self.start, self.end = spec, 0, 0
        self.primary, self.secondary = np.zeros(0, np.int64), np.zeros(0, np.int64)

    def feed(self, primary: np.ndarray, secondary: np.ndarray, end: int, last: bool) -> list[tuple[int, str]]:
        """Cuts that are certain once the stream is known up to ``end``."""
        self.primary, self.secondary = np.concatenate([self.primary, primary]), np.concatenate([self.secondary, secondary])
        self.end = end
        least, most, out = self.spec.least, self.spec.most, []
        while self.start < end:
            low, high = self.start + least, self.start + most
            i = int(np.searchsorted(self.primary, low))
            if i < len(self.primary) and self.primary[i] <= high:
                cut, how = int(self.primary[i]), "primary"
            elif high > end and not last:
                break
            elif last and end <= high:
                cut, how = end, "end"
            else:
                j = int(np.searchsorted(self.secondary, high, "right")) - 1
                good = j >= 0 and self.secondary[j] >= low
                cut, how = (int(self.secondary[j]), "secondary") if good else (high, "max")
            out.append((cut, how))
            self.start = cut
        self.primary = self.primary[np.searchsorted(self.primary, self.start) :]
        self.secondary = self.secondary[np.searchsorted(self.secondary, self.start) :]
        return out


def landmarks(data: np.ndarray, before: np.ndarray, at: int, spec: CutSpec) -> tuple[np.ndarray, np.ndarray]:
    """Cut positions after the landmark bytes of a piece of a stream that starts at ``at``."""
    fp = window_fp(data, before).astype(np.uint32)
    found = np.flatnonzero(fp % spec.primary == spec.primary - 1) + at + 1
    second = np.zeros(0, np.int64) if spec.secondary is None else np.flatnonzero(fp % spec.secondary == spec.secondary - 1) + at + 1
    return found, second


def cut_bytes(data: bytes, spec: CutSpec) -> list[tuple[int, int, str]]:
    """(offset, length, kind of cut) of the chunks of a whole stream."""
    a = np.frombuffer(data, np.uint8)
    primary, secondary = landmarks(a, a[:0], 0, spec)
    at, out = 0, []
    for cut, how in Cutter(spec).feed(primary, secondary, len(a), True):
        out.append((at, cut - at, how))
        at = cut
    return out


def speculative_cuts(data: bytes, spec: CutSpec, block: int) -> list[int]:
    """Cuts of a stream found block by block, each block on its own, then joined.

    Every block is cut from its own start as if a piece began there; the true chain of the
    block before then runs on into the block only until it meets one of its cuts, from where
    both are the same. On data without landmarks the chains may never meet, and the true one
    runs through.
    """
    a = np.frombuffer(data, np.uint8)
    marks, guesses = [], []
    for start in range(0, len(a), block):
        part = a[start : start + block]
        marks.append(landmarks(part, a[max(0, start - WINDOW) : start], start, spec))
        own = Cutter(spec)
        own.start = start
        guesses.append([c for c, _ in own.feed(*marks[-1], start + len(part), start + len(part) == len(a))])
    primary, secondary = (np.concatenate([m[i] for m in marks]) if marks else np.zeros(0, np.int64) for i in (0, 1))
    cuts: list[int] = []
    at = 0
    for k, guess in enumerate(guesses):
        known, end = set(guess), min(len(a), (k + 1) * block)
        if at == k * block:
            cuts += guess
            at = cuts[-1] if guess else at
            continue
        while at < end and at not in known:
            reach = min(len(a), at + spec.most)
            run = Cutter(spec)
            run.start = at
            i, j = np.searchsorted(primary, [at, reach + 1])
            m, n = np.searchsorted(secondary, [at, reach + 1])
            at = run.feed(primary[i:j], secondary[m:n], reach, True)[0][0]
            cuts.append(at)
        if at in known:
            rest = guess[guess.index(at) + 1 :]
            cuts += rest
            at = rest[-1] if rest else at
    while at < len(a):
        reach = min(len(a), at + spec.most)
        run = Cutter(spec)
        run.start = at
        i, j = np.searchsorted(primary, [at, reach + 1])
        m, n = np.searchsorted(secondary, [at, reach + 1])
        at = run.feed(primary[i:j], secondary[m:n], reach, True)[0][0]
        cuts.append(at)
    return cuts


def cdc_chunk(files: DataFrame, spec: CutSpec, by: str = "stream_seq", order: str = "file_no", per_file: bool = False, with_payload: bool = False) -> DataFrame:
    """Content-defined chunks of each stream: its payloads in order are one run of bytes.

    One pass per stream in Arrow batches; memory holds a batch and at most one chunk. With
    ``per_file`` every file is a stream of its own for cutting; numbers and offsets go on.
    """
    schema = CHUNKS + (", payload binary" if with_payload else "")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        stream = last_key = None
        cutter, kept, base, number = Cutter(spec), b"", 0, 0
        rows: list[tuple] = []
        offset = 0

        def take(upto: list[tuple[int, str]]) -> None:
            nonlocal kept, base, number, offset
            done = 0
            for cut, _ in upto:
                piece = kept[done : cut - base]
                rows.append((stream, number, offset, len(piece), hashlib.sha1(piece).digest(), *([piece] if with_payload else [])))
                done, number, offset = cut - base, number + 1, offset + len(piece)
            kept, base = kept[done:], base + done

        def feed(data: bytes, last: bool) -> None:
            nonlocal kept
            a = np.frombuffer(data, np.uint8)
            end = base + len(kept)
            primary, secondary = landmarks(a, np.frombuffer(kept[-WINDOW:], np.uint8) if len(kept) >= WINDOW - 1 or base == 0 else history(), end, spec)
            kept += data
            remember(data)
            take(cutter.feed(primary, secondary, end + len(a), last))

        past = b""

        def remember(data: bytes) -> None:
            nonlocal past
            past = (past + data)[-WINDOW:]

        def history() -> np.ndarray:
            return np.frombuffer(past, np.uint8)

        def fresh() -> None:
            nonlocal cutter, kept, base, past
            cutter, kept, base, past = Cutter(spec), b"", 0, b""

        for batch in batches:
            for key, place, payload in zip(batch.column(by).to_pylist(), batch.column(order).to_pylist(), batch.column("payload").to_pylist()):
                if key != stream:
                    if stream is not None:
                        feed(b"", True)
                    stream, number, offset = key, 0, 0
                    fresh()
                elif last_key is not None and place < last_key:
                    raise ValueError("a stream's files must come in order")
                last_key = place
                feed(payload or b"", per_file)
                if per_file:
                    fresh()
            if rows:
                yield _chunk_batch(rows, with_payload)
                rows = []
        if stream is not None:
            feed(b"", True)
        if rows:
            yield _chunk_batch(rows, with_payload)

    ordered = files.select(F.col(by).cast("int").alias(by), order, "payload").repartition(by).sortWithinPartitions(by, order)
    return ordered.mapInArrow(run, schema)


def _chunk_batch(rows: list[tuple], with_payload: bool) -> pa.RecordBatch:
    kinds = [pa.int32(), pa.int64(), pa.int64(), pa.int32(), pa.binary()] + [pa.binary()] * with_payload
    names = ["stream_seq", "chunk_no", "byte_off", "len", "hash"] + ["payload"] * with_payload
    return pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*rows), kinds)], names=names)


def fixed_chunk(files: DataFrame, size: int) -> DataFrame:
    """Chunks of ``size`` bytes from each file's start: shows what a shift does to fixed cuts."""
    starts = F.sequence(F.lit(0), F.greatest(F.octet_length("payload") - 1, F.lit(0)), F.lit(size))
    cut = files.where(F.octet_length("payload") > 0).select("stream_seq", "file_no", "payload", F.explode(starts).alias("at"))
    piece = F.substring(F.col("payload"), F.col("at") + 1, F.lit(size))
    place = Window.partitionBy("stream_seq").orderBy("file_no", "at")
    rows = cut.select("stream_seq", "file_no", "at", F.octet_length(piece).cast("int").alias("len"), chunk_hash(piece).alias("hash"))
    return _numbered(rows, place)


def _numbered(rows: DataFrame, place) -> DataFrame:
    before = F.coalesce(F.sum("len").over(place.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    return rows.select(F.col("stream_seq").cast("int").alias("stream_seq"), (F.row_number().over(place) - 1).cast("long").alias("chunk_no"), before.cast("long").alias("byte_off"), "len", "hash")


def line_chunks(files: DataFrame) -> DataFrame:
    """Each line of a payload is a chunk (with its line end); no Python."""
    parts = files.select("stream_seq", "file_no", F.split(F.col("payload").cast("string"), "\n", -1).alias("parts"))
    lines = parts.select("stream_seq", "file_no", F.size("parts").alias("n"), F.posexplode("parts").alias("at", "line"))
    whole = F.when(F.col("at") < F.col("n") - 1, F.concat("line", F.lit("\n"))).otherwise(F.col("line"))
    rows = lines.withColumn("piece", F.encode(whole, "UTF-8")).where(F.octet_length("piece") > 0)
    rows = rows.select("stream_seq", "file_no", "at", F.octet_length("piece").cast("int").alias("len"), chunk_hash(F.col("piece")).alias("hash"))
    return _numbered(rows, Window.partitionBy("stream_seq").orderBy("file_no", "at"))


def row_chunks(df: DataFrame, columns: list[Column], stream: Column, order: list[Column]) -> DataFrame:
    """Each row, written as text with | between its columns, is a chunk."""
    text = F.encode(F.concat_ws("|", *[c.cast("string") for c in columns]), "UTF-8")
    rows = df.select(stream.cast("int").alias("stream_seq"), text.alias("piece"), *[c.alias(f"o{i}") for i, c in enumerate(order)])
    place = Window.partitionBy("stream_seq").orderBy(*[f"o{i}" for i in range(len(order))], "piece")
    rows = rows.withColumns({"len": F.octet_length("piece").cast("int"), "hash": chunk_hash(F.col("piece"))})
    before = F.coalesce(F.sum("len").over(place.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    return rows.select("stream_seq", (F.row_number().over(place) - 1).cast("long").alias("chunk_no"), before.cast("long").alias("byte_off"), "len", "hash")


def extract_chunk_info(chunks: DataFrame) -> DataFrame:
    """Only hashes and lengths: what a simulation needs, and nothing of the data."""
    return chunks.select("stream_seq", "chunk_no", "len", "hash")


def size_stats(df: DataFrame, column: str = "len") -> DataFrame:
    c = F.col(column)
    return df.agg(F.count("*").alias("n"), F.min(c).cast("long").alias("least"), F.round(F.avg(c), 6).alias("mean"), F.max(c).cast("long").alias("most"), F.round(F.stddev_pop(c), 6).alias("spread"))
