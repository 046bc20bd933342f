"""Workloads and experiments take all rows and the whole grid."""

from pyspark.sql import functions as F

from segdedup.plans import catalogue
from segdedup.sources import workload
from segdedup.sources.tables import load


def test_the_server_dumps_five_tables(spark, tiny):
    last = workload.server(spark, tiny).where("day = 14").where(F.col("file_no") < 5 * (1 << 40))
    (n,) = last.agg(F.sum(F.size(F.split(F.decode("payload", "UTF-8"), "\n")) - 1)).first()
    rows = sum(load(spark, tiny, t).count() for t in ("orders", "lineitem", "customer", "part", "supplier"))
    assert 0.98 * rows <= n <= rows


def test_every_source_is_shifted(spark, tiny):
    sources = load(spark, tiny, "documents").select("source").distinct().count()
    streams = {(r.machine, r.stream_seq) for r in workload.prefix_shift(spark, tiny, 4096).select("machine", "stream_seq").distinct().collect()}
    assert len(streams) == len({s for _, s in streams}) == 2 * sources
    found = {r["method"]: r for r in catalogue.QUERIES["boundary_overlap"](spark, tiny).collect()}
    assert all(r["n_segments"] >= sources for r in found.values())


def test_schedules_run_over_the_same_weeks(spark, tiny, monkeypatch):
    weeks, made = [], workload.desktops
    monkeypatch.setattr(workload, "desktops", lambda spark, d, schedule=workload.Schedule(): weeks.append(schedule.weeks) or made(spark, d, schedule))
    catalogue.QUERIES["exp_schedule_mix"](spark, tiny)
    assert weeks and set(weeks) == {workload.Schedule().weeks}


def test_the_whole_grid_of_memory(spark, tiny):
    schemes = [r["scheme"] for r in catalogue.QUERIES["exp_ram_model"](spark, tiny).collect()]
    assert sum(s.startswith("hooks") for s in schemes) == 3 * 5 and sum(s.startswith("bloom") for s in schemes) == 4
    assert len(set(schemes)) == len(schemes)


def test_the_filter_grows_with_the_chunks(spark, tiny, monkeypatch):
    asked, made = [], catalogue.baselines.bloom_asof
    monkeypatch.setattr(catalogue.baselines, "bloom_asof", lambda chunks, bits: asked.append(bits) or made(chunks, bits))
    chunks = catalogue.lines(spark, tiny)
    for part in (chunks, chunks.where("stream_seq < 20")):
        catalogue._paged(spark, tiny, part)
        assert asked.pop() == 8 * part.select("hash").distinct().count()
