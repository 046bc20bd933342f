"""The SQL face: functions that Catalyst inlines, and table functions."""

from __future__ import annotations

from pyspark.sql import SparkSession
from pyspark.sql.functions import udtf

from segdedup.operators.chunking import Cutter
from segdedup.spec import CutSpec

# SQL text of the functions.
FUNCTIONS = {
    "lead32(hash BINARY) RETURNS BIGINT": "CAST(conv(hex(substring(hash, 1, 4)), 16, 10) AS BIGINT)",
    "hash_tail(hash BINARY) RETURNS BIGINT": "CAST(conv(right(hex(hash), 15), 16, 10) AS BIGINT)",
    "is_hook(hash BINARY, bits INT) RETURNS BOOLEAN": "shiftright(CAST(conv(hex(substring(hash, 1, 4)), 16, 10) AS BIGINT), 32 - bits) = 0",
    "landmark(hash BINARY, divisor BIGINT) RETURNS BOOLEAN": "CAST(conv(right(hex(hash), 15), 16, 10) AS BIGINT) % divisor = divisor - 1",
    "dedup_factor(original BIGINT, kept BIGINT) RETURNS DOUBLE": "try_divide(original, kept)",
}


@udtf(returnType="stream_seq int, seg_no int, first_chunk long, n_chunks int, cut string")
class SegmentStream:
    """segment_stream(TABLE(chunks) PARTITION BY stream_seq ORDER BY chunk_no, mean): one row per segment."""

    def __init__(self):
        self.cutter = self.stream = None
        self.seen = self.number = self.start = 0

    def _out(self, cuts):
        for end, how in cuts:
            yield self.stream, self.number, self.start, end - self.start, how
            self.number, self.start = self.number + 1, end

    def eval(self, row, mean: int):
        import numpy as np

        if self.cutter is None:
            self.spec = CutSpec.from_mean(mean)
            self.cutter, self.stream = Cutter(self.spec), row["stream_seq"]
        tail = int(bytes(row["hash"]).hex()[-15:], 16)
        here, none = np.array([self.seen]), np.zeros(0, np.int64)
        marks = [here if divisor and tail % divisor == divisor - 1 else none for divisor in (self.spec.primary, self.spec.secondary)]
        self.seen += 1
        yield from self._out(self.cutter.feed(*marks, self.seen - 1, False))

    def terminate(self):
        import numpy as np

        if self.cutter is not None:
            none = np.zeros(0, np.int64)
            yield from self._out(self.cutter.feed(none, none, self.seen, True))


@udtf(returnType="chunk_no int, byte_off long, len int, sha1 string")
class CutBytes:
    """cut_bytes(payload, mean): the content-defined chunks of one value."""

    def eval(self, payload: bytes, mean: int):
        import hashlib

        from segdedup.operators.chunking import cut_bytes

        for i, (at, n, _) in enumerate(cut_bytes(bytes(payload), CutSpec.from_mean(mean))):
            yield i, at, n, hashlib.sha1(bytes(payload)[at : at + n]).hexdigest()


def register(spark: SparkSession) -> None:
    for signature, body in FUNCTIONS.items():
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {signature} RETURN {body}")
    spark.udtf.register("segment_stream", SegmentStream)
    spark.udtf.register("cut_bytes", CutBytes)
