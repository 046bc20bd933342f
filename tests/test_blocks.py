import random

import pytest

from segdedup.operators.chunking import cut_bytes
from segdedup.sources.blocks import cdc_chunk_blocks, read_blocks
from segdedup.spec import CutSpec


@pytest.mark.parametrize("block", [500, 4096, 1 << 20])
def test_blocks_give_the_chunks_of_the_stream(spark, tmp_path, block):
    r, spec = random.Random(block), CutSpec.from_mean(64)
    streams = [bytes(r.choice(b"abcdefgh \n") for _ in range(n)) for n in (9000, 3, 0, 5000)] + [b"z" * 4000]
    paths = []
    for i, data in enumerate(streams):
        (tmp_path / f"s{i}").write_bytes(data)
        paths.append(str(tmp_path / f"s{i}"))
    rows = cdc_chunk_blocks(read_blocks(spark, paths, block, spec.most), spec).collect()
    for i, data in enumerate(streams):
        own = sorted((x.chunk_no, x.byte_off, x.len) for x in rows if x.stream_seq == i)
        assert own == [(k, a, n) for k, (a, n, _) in enumerate(cut_bytes(data, spec))]
