"""Grids of runs: the same figures as run by run, without what grows with the square of a common chunk."""

import hashlib

import pytest
from pyspark.sql import functions as F

from segdedup.functions.hashing import leading_zeros
from segdedup.operators import champions, dedupe, hooks
from segdedup.plans import experiments
from segdedup.sources import workload


def digest(x):
    return hashlib.sha1(str(x).encode()).digest()


#: Chunks that are hooks at a rate of 1/2, and others.
SAMPLED, OTHERS = ([i for i in range(4000) if (digest(i)[0] < 128) == hook] for hook in (True, False))


def history(spark, contents):
    rows = [((s // 90 << 32) + s % 90, pos, digest(x), 10 + x % 7) for s, xs in enumerate(contents) for pos, x in enumerate(xs)]
    return spark.createDataFrame(rows, "seg_id long, pos int, hash binary, len int")


@pytest.fixture(scope="module")
def shared_lines(spark):
    """180 segments of two streams: three chunks that all have, some that come again once or in a third of them, one of its own."""
    contents = []
    for s in range(180):
        again = [SAMPLED[10 + s % 60], OTHERS[10 + s % 60], SAMPLED[100 + s % 3], OTHERS[100 + s // 2 % 3], SAMPLED[100 + s // 60]]
        contents.append([SAMPLED[0], SAMPLED[1], OTHERS[0], *again, OTHERS[500 + s], SAMPLED[0]])
    seg = history(spark, contents).persist()
    yield seg
    seg.unpersist()


def singly(seg, bits, cap, most):
    """(kept chunks, kept bytes, loads) for each number of champions, one run at a time and in Python."""
    held, index, out = {}, {}, {m: [0, 0, 0] for m in range(most + 1)}
    by = {}
    for r in sorted(seg.collect(), key=lambda r: (r.seg_id, r.pos)):
        by.setdefault(r.seg_id, {})[bytes(r.hash)] = r.len
    for s, chunks in by.items():
        own = [h for h in chunks if h[0] >> 8 - bits == 0]
        owners = {}
        for i, h in enumerate(own):
            for m in index.get(h, [])[-cap if cap else 0 :]:
                owners[m] = owners.get(m, 0) | 1 << i
        picked = [m for m, _ in champions.greedy(owners, None, most)]
        for m in out:
            new = [h for h in chunks if not any(h in held[x] for x in picked[:m])]
            out[m] = [out[m][0] + len(new), out[m][1] + sum(chunks[h] for h in new), out[m][2] + len(picked[:m])]
        held[s] = set(chunks)
        for h in own:
            index.setdefault(h, []).append(s)
    return out


def test_grid_gives_the_figures_of_single_runs(spark, shared_lines):
    got = experiments.run_grid(shared_lines, [1, 2], [1, 3, None], 4, [0, 1, 2, 4]).collect()
    assert len(got) == 24
    expected = {(n, cap): singly(shared_lines, n, cap, 4) for n in (1, 2) for cap in (1, 3, None)}
    for r in got:
        assert [r.kept_chunks, r.kept_bytes, r.n_loads] == expected[r.bits, r.cap or None][r.m]
        assert r.n_segments == 180 and r.n_unique == len({bytes(x.hash) for x in shared_lines.select("hash").collect()})


def test_no_cap_makes_no_pair_for_each_two_segments(spark, shared_lines, monkeypatch):
    counts, plain = [], champions.choose_grid
    monkeypatch.setattr(champions, "choose_grid", lambda candidates, *more: counts.append(candidates.count()) or plain(candidates, *more))
    experiments.run_grid(shared_lines, [1], [1, 2, None], 4, [4]).collect()
    (n,) = counts
    assert n <= 2 * hooks.segment_hooks(shared_lines, 1).count()


def test_no_list_of_champions_goes_with_each_chunk(spark, shared_lines, monkeypatch):
    """The rows that a judgement deals out hold a champion of a segment once, not once for each chunk."""
    candidates = hooks.lookup_asof(hooks.segment_hooks(shared_lines, 1), 8)
    chosen = champions.choose_grid(candidates.withColumn("zeros", leading_zeros(F.col("hook"))), [1], [8], 10).persist()
    dealt, plain = [], dedupe.fold

    def counting(df, *more):
        # lists beside chunks, or champions as rows
        n = F.size("manifest_ids") if "manifest_ids" in df.columns else F.col("code").isNotNull().cast("long")
        dealt.append(df.agg(F.sum(n)).first()[0])
        return plain(df, *more)

    monkeypatch.setattr(dedupe, "fold", counting)
    dedupe.tally(shared_lines, chosen, 1, 10).collect()
    assert dealt == [chosen.count()]
    chosen.unpersist()


def test_rows_of_the_server_move_before_they_are_dealt_to_days(spark, tiny):
    plan = workload.server(spark, tiny)._jdf.queryExecution().executedPlan().toString()
    assert plan.count("Exchange hashpartitioning") == 1
    assert plan.index("Generate explode") < plan.index("Exchange hashpartitioning")
