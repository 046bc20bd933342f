import pytest
from pyspark.sql import functions as F

import corpus_pipeline
from segdedup.llm import decontaminate, line_dedup, near_dup, packing, pii, quality, secrets, substring_dedup
from segdedup.llm.common import checkpointed
from tests.llm import brute
from tests.llm.test_operators import check_pieces, frame


def texts_of(df):
    return {r.doc_id: r.text for r in df.select("doc_id", "text").collect()}


def test_stages(spark, tiny):
    docs = spark.read.parquet(f"{tiny}/documents.parquet")
    steps = [docs]
    for _, stage in corpus_pipeline.STAGES:
        steps.append(checkpointed(stage(spark, steps[-1], tiny)))
    assert all(s.columns == docs.columns for s in steps[1:-1])
    raw, good, clean, single, safe = map(texts_of, steps[:-1])

    net = quality.fit_quality(docs, spark.read.parquet(f"{tiny}/labels.parquet"))
    scores = dict(zip(raw, net.scores([(t or "").encode() for t in raw.values()])))
    assert set(good) == {d for d in raw if scores[d] >= 0.5}
    labels = {r.doc_id: r.quality for r in spark.read.parquet(f"{tiny}/labels.parquet").collect()}
    assert sum(labels.get(d) == 1 for d in raw if d not in good) <= 1

    spread = {}
    source = {r.doc_id: r.source for r in docs.collect()}
    for d, t in good.items():
        for line in t.split("\n"):
            spread.setdefault(line.strip(" \t\r"), set()).add(source[d])
    bad = {line for line, s in spread.items() if len(s) >= line_dedup.SITES and len(line) >= line_dedup.LEAST_CHARS}
    assert bad
    assert clean == {d: "\n".join(x for x in t.split("\n") if x.strip(" \t\r") not in bad) for d, t in good.items()}
    assert {r.doc_id: r.n_chars for r in steps[2].collect()} == {d: len(t) for d, t in clean.items()}

    found = brute.components(sorted(clean.items()), 5, 80)
    assert set(single) == {c for _, c in found.values()}
    assert all(single[d] == clean[d] for d in single)

    items = [r.text for r in spark.read.parquet(f"{tiny}/benchmark.parquet").collect()]
    plain = lambda t: " ".join(t.lower().split())
    holders = {d for d, t in single.items() if any(f" {plain(i)} " in f" {plain(t)} " for i in items)}
    assert holders and not holders & set(safe)
    leaked = {r.doc_id for r in decontaminate.find_leaks(steps[3], spark.read.parquet(f"{tiny}/benchmark.parquet")).collect()}
    assert set(safe) == set(single) - leaked

    assert check_pieces(safe, steps[-1].collect())


def test_run(spark, tiny):
    assert set(corpus_pipeline.run(spark, tiny).columns) >= {"doc_id", "start", "length", "sequence_id", "offset"}
    assert [n for n, _ in corpus_pipeline.STAGES] == ["quality", "line_dedup", "near_dup", "decontamination", "packing"]


NAMES = "score held_out line_key sites tag words n_lines __gone n_words digest anchor component_id kept leaf doc packed packer ids start n_entities block item_id".split()


@pytest.mark.parametrize("case", ["clashing", "empty", "nulls"])
def test_extra_columns_nulls_and_empty_tables(spark, case):
    docs = frame(spark, ["one text of some words here", None, "", "one text of some words here"])
    if case == "clashing":
        docs = docs.withColumns({n: F.lit("x") for n in NAMES})
    if case == "empty":
        docs = docs.limit(0)
    if case == "nulls":
        docs = docs.withColumns({c: F.lit(None).cast(t) for c, t in docs.dtypes})
    n = docs.count()
    bench = spark.createDataFrame([(1, "some words here and there")], "item_id long, text string")
    assert packing.pack(docs).count() >= n
    assert quality.score_quality(docs, quality.ByteNet.fresh()).count() == n
    assert quality.keep_good(docs, None).count() == n
    assert secrets.scan_secrets(docs).count() == n
    assert pii.replace_entities(docs, "k").count() == n
    assert substring_dedup.remove_repeats(docs).count() == n
    assert line_dedup.without_shared_lines(docs).count() == n
    assert near_dup.near_duplicates(docs).count() == n
    assert near_dup.one_of_each(docs).columns == docs.columns
    assert decontaminate.without_leaks(docs, bench).count() == n
