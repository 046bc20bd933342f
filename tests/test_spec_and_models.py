import pytest

from segdedup.operators import cost_model as m
from segdedup.spec import PROFILES, CutSpec, RunConfig


def test_scaling_gives_the_stated_thresholds():
    assert CutSpec.from_mean(4096) == CutSpec(1856, 11299, 2179, 1099)
    assert CutSpec.from_mean(2560) == CutSpec(1160, 7062, 1362, 687)
    assert CutSpec.for_segments(10 << 20, 4096) == CutSpec.from_mean(2560)
    assert CutSpec.from_mean(128).primary % CutSpec.from_mean(128).secondary
    assert PROFILES["paper"].segments.least == 1160


def test_refuses_unusable_parameters():
    with pytest.raises(ValueError):
        CutSpec(5, 4, 3)
    with pytest.raises(ValueError):
        RunConfig(segmentation="round")
    with pytest.raises(ValueError):
        RunConfig(ids_per_hook=0)


def test_closed_forms():
    assert round(m.key_bytes(), 1) == 21.7
    assert round(m.most_unique(4096, 10 * m.TIB, 1) / 1e9, 1) == 2.7
    assert round(m.full_index_size(10 * m.TIB, 4096) / m.GIB) == 100
    assert round(m.hook_index_ram(4096, 1 / 64) / m.GIB) == 17
    assert round(m.bloom_ram(8192) / m.GIB) == 25
    assert m.full_index_rate(4096) == 4096 * 250
    assert round(m.seek_bound_rate(0.2)) == 250 and round(m.seek_bound_rate(0.2, 10)) == 2500
    stored, more, share = m.holding_area(30, 0.05)
    assert round(stored, 2) == 2.45 and round(more, 2) == 0.41 and round(share, 2) == 0.29
    assert round(m.manifest_share(4096), 2) == 0.01
    assert m.rate_for_equal_factor([(1, 10.0), (3, 20.0)], 15.0) == 2
    assert m.rate_for_equal_factor([(1, 10.0)], 15.0) is None
