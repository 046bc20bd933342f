import random
import zlib

import pytest

from segdedup.operators import baselines, champions, dedupe, hooks, segmentation, store
from segdedup.plans import catalogue, experiments
from segdedup.spec import CutSpec, RunConfig


def hooked(spark, rows):
    return spark.createDataFrame([(i, h) for i, hs in rows for h in hs], "seg_id long, hook string")


def picks(candidates, most=10):
    return [(r.manifest_id, r.score) for r in sorted(champions.choose_champions(candidates, most).collect(), key=lambda r: r["rank"])]


def test_example_of_champion_choice(spark):
    own = hooked(spark, [(1, "abcdef"), (2, "zabcdf"), (3, "mnopqr"), (4, "bcdemn")])
    asked = hooks.lookup_asof(own, None).where("seg_id = 4")
    assert picks(asked) == [(1, 4), (3, 2)]
    top = sorted((r["rank"], r.manifest_id) for r in champions.choose_topk(asked, 2).collect())
    assert [m for _, m in top] == [1, 2]


def test_tie_goes_to_the_newest(spark):
    own = hooked(spark, [(1, "a"), (2, "b"), (3, "ab")])
    assert picks(hooks.lookup_asof(own, None).where("seg_id = 3")) == [(2, 1), (1, 1)]


def test_cap_drops_the_oldest(spark):
    own = hooked(spark, [(i, "h") for i in (1, 2, 3, 4)])
    seen = {}
    for r in hooks.lookup_asof(own, 2).collect():
        seen.setdefault(r.seg_id, set()).add(r.manifest_id)
    assert seen == {2: {1}, 3: {1, 2}, 4: {2, 3}}
    assert hooks.build_index(own.where("seg_id < 4"), 2).first().manifests == [2, 3]


def test_coverage_is_judged_by_the_index(spark):
    own = hooked(spark, [(1, "ab"), (2, "a"), (3, "ab")])
    assert sorted(picks(hooks.lookup_asof(own, 1).where("seg_id = 3"))) == [(1, 1), (2, 1)]


def chunks_of(spark, streams):
    import hashlib

    rows = [(s, i, i, 10, hashlib.sha1(c.encode()).digest()) for s, text in enumerate(streams) for i, c in enumerate(text)]
    return spark.createDataFrame(rows, "stream_seq int, chunk_no long, byte_off long, len int, hash binary")


def test_self_duplicates_without_champions(spark):
    seg = segmentation.segment_fixed(chunks_of(spark, ["xyx"]), 1000)
    marked = dedupe.mark_against(seg, champions.choose_champions(hooks.lookup_asof(hooks.segment_hooks(seg, 0), 1), 0))
    assert [r.verdict for r in marked.orderBy("pos").collect()] == ["new", "new", "self"]


def test_locations_chain_back(spark):
    seg = segmentation.segment_fixed(chunks_of(spark, ["ab", "ab", "ab"]), 1000)
    marked = dedupe.mark_against(seg, champions.choose_champions(hooks.lookup_asof(hooks.segment_hooks(seg, 0), 1), 10))
    homes = dedupe.resolve_locations(marked).collect()
    assert len(homes) == 6 and {r.home for r in homes} == {0}


def test_locations_need_one_pass_and_no_checkpoint(spark, tiny):
    """a chain of any length is followed in one exchange, and the texts of the snapshots are neither shuffled nor kept."""
    rows = [(i, b"h", i - 1 if i else None, "champion" if i else "new") for i in range(200)]
    decisions = spark.createDataFrame(rows, "seg_id long, hash binary, via_manifest long, verdict string")
    homes = dedupe.resolve_locations(decisions)
    plan = homes._jdf.queryExecution().executedPlan().toString()
    assert plan.count("Exchange") == 1 and {r.home for r in homes.collect()} == {0}
    files = catalogue.files(spark, tiny)
    assert not files.is_cached and "hashpartitioning" not in "".join(x for x in files._jdf.queryExecution().executedPlan().toString().split("\n") if "payload" in x or "text" in x)
    place = catalogue.resolve_locations(spark, tiny)._jdf.queryExecution().optimizedPlan().toString()
    assert "Join" not in place.split("InMemoryRelation")[0]


@pytest.mark.parametrize("seed", range(3))
def test_every_chunk_a_hook_is_exact(spark, seed):
    r = random.Random(seed)
    streams = ["".join(r.choice("abcdefghijklmnopqrstuvwxyz0123456789") for _ in range(60)) for _ in range(6)]
    result = experiments.run(chunks_of(spark, streams), RunConfig(segments=CutSpec(4, 20, 7, 3), bits=0, max_champions=10_000, ids_per_hook=1 + seed))
    row = result.stats.first()
    assert row.n_kept == row.n_unique and row.dup_left_pct == 0


def test_rounds_equal_greedy_and_ranks_are_a_prefix(spark, tiny):
    found = hooks.lookup_asof(catalogue.seg_hooks(spark, tiny), 3)
    rows = lambda df: sorted(map(tuple, df.select("seg_id", "rank", "manifest_id", "score").collect()))
    ten = rows(champions.choose_champions(found, 4))
    assert rows(champions.choose_champions_rounds(found, 4)) == ten
    assert rows(champions.choose_champions(found, 2)) == [r for r in ten if r[1] <= 2]
    by = {}
    for seg, rank, manifest, score in ten:
        assert manifest < seg and score > 0
        assert score <= by.get((seg, rank - 1), score)
        by[seg, rank] = score


def test_fewer_duplicates_with_more_champions(spark, tiny):
    rows = catalogue.QUERIES["exp_rate_by_m"](spark, tiny).collect()
    for bits in (1, 2, 3):
        kept = [r.kept_chunks for r in sorted((r for r in rows if r.bits == bits), key=lambda r: r.m)]
        assert kept == sorted(kept, reverse=True)


def test_restored_streams_are_the_input(spark, tiny):
    rows = catalogue.QUERIES["restore_check"](spark, tiny).collect()
    assert rows and all(r.same for r in rows)


def test_files_are_restored_from_runs_of_containers(spark):
    """a chunk over a file's end, an empty file, and bytes of an older stream; a wrong manifest shows."""
    import hashlib

    def restored(rows):
        listed = spark.createDataFrame(rows, "stream_seq int, seg_id long, pos int, len int, container_id long, off long, verdict string")
        sizes = spark.createDataFrame([(0, 1, 4), (0, 2, 0), (0, 3, 5), (1, 3, 3)], "stream_seq int, file_no long, n_bytes long")
        recipes = store.file_recipes(listed, sizes)
        texts = spark.createDataFrame([(0, 1, bytearray(b"abcd")), (0, 3, bytearray(b"efghi"))], "stream_seq int, file_no long, payload binary")
        parts = store.stored_parts(texts.join(store.stores(recipes), "file_no"))
        return {(r.stream_seq, r.file_no): (r.n_bytes, bytes(r.digest)) for r in store.restore_files(recipes, parts).collect()}

    sha = lambda b: (len(b), hashlib.sha256(b).digest())
    first = [(0, 0, 0, 2, 7, 0, "new"), (0, 0, 1, 4, 7, 2, "new"), (0, 1, 0, 3, 8, 0, "new")]
    good = restored([*first, (1, 1 << 32, 0, 1, 7, 5, "champion"), (1, 1 << 32, 1, 2, 8, 1, "champion")])
    assert good == {(0, 1): sha(b"abcd"), (0, 3): sha(b"efghi"), (1, 3): sha(b"fhi")}
    bad = restored([*first, (1, 1 << 32, 0, 1, 7, 4, "champion"), (1, 1 << 32, 1, 2, 8, 1, "champion")])
    assert bad[1, 3] == sha(b"ehi") and bad[0, 3] == good[0, 3]


def test_restoring_moves_no_whole_streams(spark, tiny):
    """texts move by document, once each, and what is asked of containers once by file."""
    source = catalogue.files(spark, tiny)
    plan = store.file_recipes(spark.createDataFrame([], "stream_seq int, seg_id long, pos int, len int, container_id long, off long, verdict string"), source.select("stream_seq", "file_no", catalogue.F.octet_length("payload").cast("long").alias("n_bytes")))
    beside = catalogue.workload.desktops(spark, tiny, beside=store.stores(plan))
    assert set(beside.columns) == {*source.columns, "stores"}
    recipe = spark.createDataFrame([(3, 0, 0, 0, 0, 5, True), (3, 0, 5, 0, 5, 2, True)], store.RECIPES)
    rows = catalogue.workload.desktops(spark, tiny, beside=store.stores(recipe)).collect()
    assert len(rows) <= 1 and all(r.file_no == 3 and r.stream_seq == 0 and len(r.stores) == 2 for r in rows)


def test_cache_needs_fewer_loads(spark, tiny):
    off, on = sorted(catalogue.QUERIES["exp_manifest_cache"](spark, tiny).collect(), key=lambda r: r.cached)
    assert on.n_loads <= off.n_loads * 1.02 and on.df >= off.df * 0.99


def test_bloom_filter_denies_no_known_hash(spark):
    chunks = chunks_of(spark, ["abcdefghij", "abcxyz"])
    known = chunks.where("stream_seq = 0").select("hash")
    answers = baselines.bloom_test(chunks.select("hash"), baselines.bloom_build(known, 997), 997)
    assert answers.join(known.distinct(), "hash").where("not maybe").isEmpty()


def test_containers(spark):
    rows = [(0, i, 0, n, bytes([i])) for i, n in enumerate((6, 6, 20, 4, 4))]
    df = spark.createDataFrame(rows, "stream_seq int, chunk_no long, seg_id long, len int, hash binary")
    got = [(r.container_id, r.off) for r in store.pack_containers(df, 12).orderBy("chunk_no").collect()]
    assert got == [(0, 0), (0, 6), (1, 0), (2, 0), (2, 4)]


def test_wire_cost_of_a_client_that_compresses(spark):
    payloads = [b"a" * 400, b"xy", b"b" * 400]
    chunks = spark.createDataFrame([(0, i, bytearray(p)) for i, p in enumerate(payloads)], "stream_seq int, chunk_no long, payload binary")
    schema = "seg_id long, stream_seq int, chunk_no long, len int, verdict string"
    verdicts = spark.createDataFrame([(0, 0, i, len(p), v) for i, (p, v) in enumerate(zip(payloads, ("new", "new", "self")))], schema)
    plain, packed = dedupe.wire_cost(verdicts).first(), dedupe.wire_cost(verdicts, packed=store.packed_lengths(chunks)).first()
    assert (plain.chunks_up, plain.wire) == (402, 402 + 60 + 1)
    assert packed.chunks_up == len(zlib.compress(payloads[0], 6)) + 2 and packed.wire == packed.chunks_up + 61


def test_lru(spark):
    df = spark.createDataFrame([(i, 1, m) for i, m in enumerate((1, 2, 1, 3, 2))], "seg_id long, rank int, manifest_id long")
    assert tuple(store.simulate_lru(df, 2).first())[1:] == (5, 1, 4)


def test_plans_have_no_needless_work(spark, tiny):
    plan = hooks.lookup_asof(hooks.segment_hooks(catalogue.seg_chunks(spark, tiny), 4), 1)._jdf.queryExecution().toString()
    physical = plan[plan.index("Physical Plan") :]
    assert "CartesianProduct" not in physical and "BroadcastNestedLoop" not in physical


def test_expiring_index_keeps_buckets_and_forgets_by_hook(spark, tmp_path):
    """a state holds many hooks, and each of them goes at its own time; the gap of three batches is 30 days."""
    import datetime

    from segdedup.streaming import ingest

    day = lambda n: datetime.datetime(2024, 1, 1) + datetime.timedelta(days=n)
    batches = [[(0, "a", 1), (1, "b", 1)], [(30, "b", 2), (31, "c", 2)], [(32, "a", 3), (33, "b", 3), (33, "c", 4)]]
    folder, calls = str(tmp_path / "in"), "ts timestamp, hook string, seg_id long"
    for i, rows in enumerate(batches):
        spark.createDataFrame([(day(n), h, s) for n, h, s in rows], calls).coalesce(1).write.mode("append").parquet(folder)
        found = ingest.expiring_index(spark.readStream.schema(calls).parquet(folder), 2, "20 days", buckets=1)
        out = found.writeStream.format("parquet").option("path", str(tmp_path / "out")).option("checkpointLocation", str(tmp_path / "state"))
        out.trigger(availableNow=True).start().awaitTermination()
    rows = sorted(tuple(r) for r in spark.read.schema(found.schema).parquet(str(tmp_path / "out")).collect())
    assert rows == [(2, 1, "b"), (3, 1, "b"), (3, 2, "b"), (4, 2, "c")]


def test_a_grid_holds_each_choice(spark, tiny):
    """what one code says of a segment and a manifest is the choice at each rate and cap."""
    from segdedup.functions.hashing import leading_zeros

    found = hooks.lookup_asof(catalogue.seg_hooks(spark, tiny), 3).withColumn("zeros", leading_zeros(catalogue.F.col("hook")))
    got = champions.choose_grid(found, [1, 2], [1, 3], 4).collect()
    for at, (bits, cap) in enumerate([(1, 1), (1, 3), (2, 1), (2, 3)]):
        want = champions.choose_champions(found.where(f"zeros >= {bits} and recency <= {cap}"), 4).collect()
        ranks = {(r.seg_id, champions.ranks_of(r.code, 4, 4)[at], r.manifest_id) for r in got if champions.ranks_of(r.code, 4, 4)[at]}
        assert ranks == {(r.seg_id, r["rank"], r.manifest_id) for r in want}


def _near_best_by_hand(seg_chunks, most):
    held = {}
    for seg, h, n in seg_chunks:
        held.setdefault(seg, {})[h] = n
    out = set()
    for seg, own in held.items():
        own = dict(own)
        for rank in range(1, most + 1):
            score, m = max(((sum(n for h, n in own.items() if h in held[x]), x) for x in held if x < seg), default=(0, 0))
            if not score:
                break
            out.add((seg, rank, m, score, sum(h in held[m] for h in own)))
            own = {h: n for h, n in own.items() if h not in held[m]}
    return out


@pytest.mark.parametrize("few", [1, 3, 64])
def test_near_best_choice_of_common_chunks(spark, monkeypatch, few):
    """the same choice whether chunks are few or common, without a pair of segments for a common one."""
    import random

    from segdedup.operators import near_best

    monkeypatch.setattr(near_best, "FEW", few)
    monkeypatch.setattr(near_best, "LEAST_BLOCK", 7)
    dice = random.Random(3)
    rows = [(s * near_best.STREAM_STRIDE + i, h) for s in range(3) for i in range(40) for h in [0] * (dice.random() < 0.7) + [dice.randrange(1 + dice.randrange(60)) for _ in range(8)]]
    chunks = spark.createDataFrame([(seg, bytearray(h.to_bytes(20)), 3 + h % 5) for seg, h in rows], "seg_id long, hash binary, len int")
    shared = near_best.shared_chunks(chunks).persist()
    assert shared.where("hash is null").agg({"earlier": "max"}).first() and shared.where(f"size(earlier) >= {few}").isEmpty()
    found = near_best.near_best(shared, 4)
    assert {tuple(r) for r in found.collect()} == _near_best_by_hand([(seg, h, 3 + h % 5) for seg, h in rows], 4)
    assert near_best.totals(shared) == (len(rows), len({h for _, h in rows}), len(set(rows)))
    shared.unpersist()


def test_duplicates_left_come_from_what_each_rank_adds(spark):
    """F14 to F17, F19: no chunk is judged again once the champions are chosen."""
    from segdedup.operators import metrics

    added = spark.createDataFrame([(1, 6), (3, 1)], "rank int, n long")
    found = metrics.dup_left_by_m(added, 18, 20, 10, 3).orderBy("m").collect()
    assert [tuple(r) for r in found] == [(0, 18, 80.0), (1, 12, 20.0), (2, 12, 20.0), (3, 11, 10.0)]


def test_contributors_are_those_of_the_verdicts(spark, tiny):
    """what a champion adds by bytes is what the verdicts say that it removes."""
    from segdedup.operators import baselines, metrics
    from segdedup.plans import experiments

    seg = catalogue.seg_chunks(spark, tiny)
    ranked = experiments.ranked_chunks(seg, baselines.oracle_greedy(seg, 10))
    counts = [r.n for r in metrics.contributors(ranked).collect()]
    found = {r.method: r for r in catalogue.QUERIES["contributors"](spark, tiny).collect()}
    assert set(found) == {"variable", "fixed"} and found["variable"].n_segments == len(counts)
    assert found["variable"].mean_contributors == pytest.approx(sum(counts) / len(counts), abs=1e-6)


def test_contributors_leave_nothing_on_disk_for_the_next_segmentation(spark, tiny, monkeypatch):
    """what was shuffled to count a segmentation goes before the next begins, but for what its cached rows came from."""
    import time

    from segdedup.operators import near_best

    catalogue.lines(spark, tiny).count()
    statuses = lambda: spark.sparkContext._jsc.sc().env().mapOutputTracker().shuffleStatuses()
    seen, real = [], near_best.shared_chunks

    def watched(cut):
        if not seen:
            catalogue.freed(spark)
        time.sleep(2)  # Spark's cleaner works beside the driver
        seen.append(statuses().size())
        return real(cut)

    monkeypatch.setattr(near_best, "shared_chunks", watched)
    catalogue.QUERIES["contributors"](spark, tiny)
    assert len(seen) == 2 and seen[1] <= seen[0] + 1
