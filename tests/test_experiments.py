"""The shapes that the experiments should show, on the smallest tables, with room for chance."""

import pytest

from segdedup.plans import catalogue

Q = catalogue.QUERIES


def rows(spark, tiny, name):
    return [r.asDict() for r in Q[name](spark, tiny).collect()]


def test_few_earlier_segments_suffice(spark, tiny):
    found = rows(spark, tiny, "exp_locality_desktops")
    for mean in {r["segment_mean"] for r in found}:
        curve = [r["dup_left_pct"] for r in sorted((r for r in found if r["segment_mean"] == mean), key=lambda r: r["m"])]
        assert curve == sorted(curve, reverse=True)
        assert curve[0] > 75 and curve[2] < 15 and curve[5] < 3


def test_factor_falls_with_rate_and_segment_size(spark, tiny):
    found = {(r["segment_mean"], r["bits"]): r for r in rows(spark, tiny, "exp_df_desktops")}
    for mean in (16, 32, 64):
        factors = [found[mean, b]["df"] for b in (1, 2, 3, 4)]
        assert factors == sorted(factors, reverse=True)
        assert all(found[mean, b]["df"] <= found[mean, b]["exact_df"] + 1e-6 for b in (1, 2, 3, 4))
    for b in (1, 2, 3, 4):
        assert found[64, b]["df"] >= found[16, b]["df"]


def test_factor_depends_on_hooks_per_segment(spark, tiny):
    found = {(r["segment_mean"], r["bits"]): r["df"] for r in rows(spark, tiny, "exp_df_by_hooks")}
    for b in (1, 2, 3):
        assert abs(found[16, b] - found[32, b + 1]) < 0.25 * found[16, b]


def test_loads(spark, tiny):
    per_segment = {(r["segment_mean"], r["bits"]): r["loads_per_segment"] for r in rows(spark, tiny, "exp_loads_per_segment")}
    per_mb = {(r["segment_mean"], r["bits"]): r["loads_per_mb"] for r in rows(spark, tiny, "exp_loads_per_mb")}
    for b in (1, 2, 3, 4):
        assert per_segment[16, b] < per_segment[64, b] < 10
        assert per_mb[16, b] > per_mb[64, b]


def test_variable_segments_are_no_worse(spark, tiny):
    found = {(r["method"], r["bits"]): r["df"] for r in rows(spark, tiny, "exp_fixed_vs_variable")}
    assert all(found["variable", b] >= 0.97 * found["fixed", b] for b in (1, 2, 3))


def test_poor_locality_costs_io_or_factor(spark, tiny):
    found = {(r["scheme"], r["locality"]): r for r in rows(spark, tiny, "exp_locality_degradation")}
    assert found["paged", "poor"]["df"] == found["paged", "good"]["df"]
    assert found["paged", "poor"]["io_per_mb"] > found["paged", "good"]["io_per_mb"]
    assert found["sampled", "poor"]["df"] < found["sampled", "good"]["df"]


def test_smaller_chunks_find_more(spark, tiny):
    found = [r["exact_df"] for r in sorted(rows(spark, tiny, "exp_chunk_size"), key=lambda r: r["chunk_mean"])]
    assert found == sorted(found, reverse=True)


def test_data_without_duplicates(spark, tiny):
    (row,) = rows(spark, tiny, "exp_control")
    assert row["df"] == pytest.approx(1, abs=0.02)


@pytest.mark.parametrize("name", ["stream_tumbling", "stream_sliding", "stream_session", "stream_expiring_index", "stream_static_join", "segment_variable_bytes", "sql_cut_bytes", "exp_df_server", "exp_locality_server", "exp_ram_model", "exp_finding_loss", "exp_schedule_mix", "exp_kinds", "compression_factor", "rel_approx_distinct"])
def test_runs(spark, tiny, name):
    assert len(rows(spark, tiny, name)) > 0
