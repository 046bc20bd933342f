import hashlib
import random

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from segdedup.functions.hashing import window_fp
from segdedup.operators import chunking, segmentation
from segdedup.operators.chunking import Cutter, cut_bytes, speculative_cuts
from segdedup.spec import CutSpec

SMALL = CutSpec.from_mean(64)


def plain_cuts(data: bytes, spec: CutSpec) -> list[int]:
    """Byte by byte, from the rule."""
    prime, out, start = (1 << 31) - 1, [], 0
    backup = None
    for i in range(len(data)):
        f = sum((data[i - k] if i >= k else 0) * pow(257, k, prime) for k in range(16)) % prime
        size = i + 1 - start
        if size < spec.least:
            continue
        if spec.secondary and f % spec.secondary == spec.secondary - 1:
            backup = i + 1
        if f % spec.primary == spec.primary - 1:
            out.append(i + 1)
            start, backup = i + 1, None
        elif size == spec.most and i + 1 < len(data):
            out.append(backup or i + 1)
            start, backup = out[-1], None
            # bytes after an earlier backup are looked at again
            for j in range(start, i + 1):
                g = sum((data[j - k] if j >= k else 0) * pow(257, k, prime) for k in range(16)) % prime
                if j + 1 - start >= spec.least:
                    assert g % spec.primary != spec.primary - 1
                    if spec.secondary and g % spec.secondary == spec.secondary - 1:
                        backup = j + 1
    if start < len(data):
        out.append(len(data))
    return out


@pytest.mark.parametrize("seed", range(4))
def test_cutter_follows_the_rule(seed):
    r = random.Random(seed)
    data = bytes(r.choice(b"abcdefgh \n") for _ in range(5000))
    cuts = cut_bytes(data, SMALL)
    assert [a + n for a, n, _ in cuts] == plain_cuts(data, SMALL)
    assert sum(n for _, n, _ in cuts) == len(data)
    assert all(SMALL.least <= n <= SMALL.most for _, n, _ in cuts[:-1])


@pytest.mark.parametrize("data", [b"", b"x", b"y" * 1000, b"z" * 5])
def test_degenerate_streams(data):
    assert sum(n for _, n, _ in cut_bytes(data, SMALL)) == len(data)
    assert speculative_cuts(data, SMALL, 100) == [a + n for a, n, _ in cut_bytes(data, SMALL)]


@settings(max_examples=30, deadline=None)
@given(st.binary(max_size=3000), st.sampled_from([64, 200, 777, 5000]))
def test_block_cuts_are_the_sequential_ones(data, block):
    assert speculative_cuts(data, SMALL, block) == [a + n for a, n, _ in cut_bytes(data, SMALL)]


def test_fingerprint_needs_only_its_window():
    data = np.random.default_rng(1).integers(0, 256, 500).astype(np.uint8)
    assert (window_fp(data)[100:] == window_fp(data[100:], data[:100])).all()


def test_landmark_cases():
    spec = CutSpec(3, 8, 7, 3)
    one = lambda p, s, n: Cutter(spec).feed(np.array(p, int), np.array(s, int), n, True)
    assert one([5], [], 12) == [(5, "primary"), (12, "end")]
    assert one([2], [], 6) == [(6, "end")]
    assert one([], [4, 6], 12) == [(6, "secondary"), (12, "end")]
    assert one([], [], 12) == [(8, "max"), (12, "end")]
    assert one([], [5], 8) == [(8, "end")]


def test_streaming_chunker_over_files(spark):
    r = random.Random(3)
    files = [(s, i, bytes(r.choice(b"abcde fghij\n") for _ in range(r.choice([0, 1, 40, 900])))) for s in range(3) for i in range(12)]
    df = spark.createDataFrame(files, "stream_seq int, file_no long, payload binary").repartition(5)
    rows = chunking.cdc_chunk(df, SMALL, with_payload=True).collect()
    for s in range(3):
        whole = b"".join(p for q, _, p in files if q == s)
        own = sorted((x for x in rows if x.stream_seq == s), key=lambda x: x.chunk_no)
        assert [(x.byte_off, x.len) for x in own] == [(a, n) for a, n, _ in cut_bytes(whole, SMALL)]
        assert b"".join(bytes(x.payload) for x in own) == whole
        assert all(hashlib.sha1(bytes(x.payload)).digest() == bytes(x.hash) for x in own)


def test_files_cut_by_themselves(spark):
    df = spark.createDataFrame([(0, 0, b"a" * 100), (0, 1, b"b" * 50)], "stream_seq int, file_no long, payload binary")
    rows = chunking.cdc_chunk(df, CutSpec(60, 100, 7, 3), per_file=True).orderBy("chunk_no").collect()
    assert [(x.byte_off, x.len) for x in rows] == [(0, 100), (100, 50)]


def test_fixed_segments(spark):
    rows = [(0, i, i, n, bytes([i])) for i, n in enumerate((4, 4, 4, 9, 1))]
    df = spark.createDataFrame(rows, "stream_seq int, chunk_no long, byte_off long, len int, hash binary")
    got = segmentation.segment_fixed(df, 8).orderBy("chunk_no").collect()
    assert [x.seg_no for x in got] == [0, 0, 1, 2, 3]
    assert [x.pos for x in got] == [0, 1, 0, 0, 0]


def test_segments_stay_in_range(spark):
    r = random.Random(5)
    rows = [(s, i, i, 10, r.randbytes(20)) for s in range(3) for i in range(500)]
    df = spark.createDataFrame(rows, "stream_seq int, chunk_no long, byte_off long, len int, hash binary")
    spec = CutSpec.from_mean(16)
    got = segmentation.segments(segmentation.segment_variable(df, spec)).collect()
    assert sum(x.n_chunks for x in got) == 1500
    assert all(spec.least <= x.n_chunks <= spec.most for x in got if x.cut != "end")


def test_shifted_stream_keeps_variable_segments(spark, tiny):
    from segdedup.plans.catalogue import QUERIES

    found = {r.method: r.mean_overlap for r in QUERIES["boundary_overlap"](spark, tiny).collect()}
    assert found["variable"] > found["fixed"]
