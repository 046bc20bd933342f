"""Verdicts on chunks, and where a duplicate is stored."""

from __future__ import annotations

from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from segdedup.operators import near_best
from segdedup.operators.champions import ranks_of
from segdedup.operators.folds import fold, runs
from segdedup.sources.tables import dropping, removed, written


def mark_self(seg_chunks: DataFrame) -> DataFrame:
    """Adds ``again``: the hash stood in the same segment before."""
    place = Window.partitionBy("seg_id", "hash").orderBy("pos")
    return seg_chunks.withColumn("again", F.row_number().over(place) > 1)


LOCATED = "seg_id long, stream_seq int, seg_no int, pos int, chunk_no long, hash binary, len int, verdict string, rank int, via_manifest long, home long"


_OWN = ("seg_id", "stream_seq", "seg_no", "pos", "chunk_no", "hash", "len")


def with_champions(seg_chunks: DataFrame, champions: DataFrame, *columns: str) -> DataFrame:
    """Chunks beside the champions of their segment, in order of ``columns``: an array of each of them, named with an s."""
    lists = champions.groupBy("seg_id").agg(F.sort_array(F.collect_list(F.struct(*columns))).alias("own"))
    return seg_chunks.join(lists.select("seg_id", *(F.col(f"own.{c}").alias(f"{c}s") for c in columns)), "seg_id", "left")


def locate(seg_chunks: DataFrame, champions: DataFrame) -> DataFrame:
    """Every chunk with its verdict (self, champion, cache or new), the manifest that lists it and its home, the segment that stores it.

    Chunks meet by hash and pass in store order, so a list of a champion need not be copied to
    each segment that chose it: that a champion holds a hash is seen in the hash's own run, and
    so is where that copy came from. Champions are earlier segments. A run holds a number for
    each segment with the hash.
    """
    # ranks run from 1, unless manifests still in memory stand between: then they are sent, and of equal ranks a loaded one goes first
    plain = "loaded" not in champions.columns
    own = champions.select("seg_id", "rank", "manifest_id") if plain else champions.withColumn("carried", ~F.col("loaded"))
    lists = with_champions(seg_chunks.select(*_OWN), own, "rank", *([] if plain else ["carried"]), "manifest_id")
    lists = lists.drop("ranks") if plain else lists

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        hash_ = segment = None
        home: dict[int, int] = {}
        for batch in batches:
            out: tuple[list, ...] = ([], [], [], [])
            hashes, segments, manifests = (batch.column(c).to_pylist() for c in ("hash", "seg_id", "manifest_ids"))
            ranks, carrieds = (None, None) if plain else (batch.column(c).to_pylist() for c in ("ranks", "carrieds"))
            for at, (h, seg) in enumerate(zip(hashes, segments)):
                if h != hash_:
                    hash_, segment, home = h, None, {}
                if seg == segment:
                    found = ("self", None, None)
                else:
                    found, segment = ("new", None, None), seg
                    for i, m in enumerate(manifests[at] or () if home else ()):
                        if m in home:
                            found = ("champion", i + 1, m) if plain else ("cache" if carrieds[at][i] else "champion", ranks[at][i], m)
                            break
                    home[seg] = seg if found[2] is None else home[found[2]]
                for column, value in zip(out, (*found, home[seg])):
                    column.append(value)
            kinds = (pa.string(), pa.int32(), pa.int64(), pa.int64())
            kept = [batch.column(c) for c in _OWN]
            yield pa.RecordBatch.from_arrays([*kept, *(pa.array(c, k) for c, k in zip(out, kinds))], names=[x.split()[0] for x in LOCATED.split(", ")])

    return fold(lists, "hash", ("seg_id", "pos"), run, LOCATED)


TALLY = "at int, rank int, n long, b long"
ALL, CHUNKS, HASHES, SEGMENTS = -1, -2, -3, -4
#: 2 to this many consecutive segments of a stream are judged side by side.
BLOCK_BITS = 12


def tally(seg_chunks: DataFrame, champions: DataFrame, configurations: int, most: int) -> DataFrame:
    """(at, rank, n, b): distinct chunks of segments and their bytes by the first champion that lists them, for each place of a configuration in a code.

    champions: ``choose_grid``. ALL are those chunks with and without one; CHUNKS, HASHES and
    SEGMENTS count what their names say. A pass by hash tells which earlier segments have a
    chunk, or that it is common; then champions meet the chunks of their segment once, in
    blocks of segments, where the common chunks of each champion lie ready once a block. So no
    list of champions goes with a chunk. Worked out at once.
    """
    spark = seg_chunks.sparkSession
    with dropping(spark):
        shared, at_shared = written(near_best.shared_chunks(seg_chunks), "shared")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        block = segment = None
        held: dict[int, frozenset] = {}
        own: dict[int, int] = {}
        lists: list[tuple] = []
        for key, part in runs(batches, "block"):
            if key != block:
                block, segment, held, own = key, None, {}, {}
            met: dict[tuple, list[int]] = {}
            for place, seg, value, code, h, earlier, hashes in zip(*(part.column(c).to_pylist() for c in ("place", "seg_id", "value", "code", "hash", "earlier", "hashes"))):
                if place & 3 == 0:
                    held[seg] = frozenset(hashes)
                    continue
                if code is not None:
                    if seg != segment:
                        segment, own, lists = seg, {}, []
                    own[value] = code
                    if value in held:
                        lists.append((held[value], code))
                elif seg == segment:
                    hits = tuple([own[m] for m in earlier if m in own] if h is None else [c for found, c in lists if h in found])
                    if hits:
                        entry = met.setdefault(hits, [0, 0])
                        entry[0] += 1
                        entry[1] += value
            sums: dict[tuple, list[int]] = {}
            for hits, (n, b) in met.items():
                for at, ranks in enumerate(zip(*(ranks_of(code, configurations, most) for code in hits))):
                    if first := min((r for r in ranks if r), default=0):
                        entry = sums.setdefault((at, first), [0, 0])
                        entry[0] += n
                        entry[1] += b
            if sums:
                rows = [(*key, *value) for key, value in sums.items()]
                kinds = (pa.int32(), pa.int32(), pa.int64(), pa.int64())
                yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*rows), kinds)], names=[x.split()[0] for x in TALLY.split(", ")])

    # one number to sort by, which Spark sorts by digits
    block, place = F.shiftright("seg_id", BLOCK_BITS), F.col("seg_id") * 4
    nothing = {n: F.lit(None).cast(t).alias(n) for n, t in (("value", "long"), ("code", "long"), ("hash", "binary"))}
    nothing |= {n: near_best.no_list(t).alias(n) for n, t in (("earlier", "array<long>"), ("hashes", "array<binary>"))}
    sets = shared.where("hash is not null").groupBy("seg_id").agg(F.collect_list("hash").alias("hashes"))
    named = champions.select(block.alias("block"), F.col("manifest_id").alias("seg_id")).distinct().join(sets, "seg_id")
    # what champions of a block have comes before its segments, and a segment's champions before its chunks
    rows = named.select("block", F.shiftleft("block", BLOCK_BITS + 2).alias("place"), "seg_id", *(nothing[c] for c in ("value", "code", "hash", "earlier")), "hashes")
    rows = rows.unionByName(champions.select(block.alias("block"), (place + 1).alias("place"), "seg_id", F.col("manifest_id").alias("value"), "code", *(nothing[c] for c in ("hash", "earlier", "hashes"))))
    rows = rows.unionByName(shared.where("seg_id >= 0").select(block.alias("block"), (place + 2).alias("place"), "seg_id", F.col("weight").alias("value"), nothing["code"], "hash", F.coalesce("earlier", nothing["earlier"]).alias("earlier"), nothing["hashes"]))
    with dropping(spark):
        judged = fold(rows, "block", ("place",), run, TALLY, lambda df, key, order: df.repartition(key).sortWithinPartitions(order))
        sums = [tuple(r) for r in judged.groupBy("at", "rank").agg(F.sum("n"), F.sum("b")).collect()]
    found = near_best.counted(shared)
    counts = [(ALL, near_best.OWN, near_best.OWN_BYTES), (CHUNKS, near_best.CHUNKS, near_best.CHUNK_BYTES), (HASHES, near_best.HASHES, near_best.HASH_BYTES)]
    sums += [(at, 0, found[n], found[b]) for at, n, b in counts] + [(SEGMENTS, 0, seg_chunks.where("pos = 0").count(), 0)]
    removed(spark, at_shared)
    return spark.createDataFrame(sums, TALLY)


def mark_against(seg_chunks: DataFrame, champions: DataFrame) -> DataFrame:
    """Every chunk with its verdict: self, champion, cache or new, and the manifest that lists it."""
    return locate(seg_chunks, champions).drop("home")


def summarise(decisions: DataFrame, *by: str) -> DataFrame:
    kept = F.col("verdict") == "new"
    return decisions.groupBy(*by).agg(
        F.sum("len").alias("original_bytes"), F.sum(F.when(kept, F.col("len")).otherwise(0)).alias("kept_bytes"), F.count("*").alias("n_chunks"), F.sum(kept.cast("long")).alias("n_kept"),
        *(F.sum((F.col("verdict") == v).cast("long")).alias(f"n_{v}") for v in ("self", "champion", "cache")),
    )


def resolve_locations(decisions: DataFrame) -> DataFrame:
    """(seg_id, hash, home): the segment in which the stored copy was new, through the chain of manifests.

    All of a chain has one hash and points to earlier segments, so one pass by hash in store
    order follows chains of any length. What ``locate`` gave is only selected.
    """
    first = decisions.where("verdict != 'self'")
    if "home" in decisions.columns:
        return first.select("seg_id", "hash", "home")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        hash_, home = None, {}
        for batch in batches:
            homes = []
            for h, seg, via in zip(*(batch.column(c).to_pylist() for c in ("hash", "seg_id", "via"))):
                if h != hash_:
                    hash_, home = h, {}
                if via != seg and via not in home:
                    raise ValueError("a chunk points to a segment that has no earlier copy")
                home[seg] = seg if via == seg else home[via]
                homes.append(home[seg])
            yield pa.RecordBatch.from_arrays([batch.column("seg_id"), batch.column("hash"), pa.array(homes, pa.int64())], names=["seg_id", "hash", "home"])

    return fold(first.select("seg_id", "hash", F.coalesce("via_manifest", "seg_id").alias("via")), "hash", ("seg_id",), run, "seg_id long, hash binary, home long")


def wire_cost(decisions: DataFrame, digest: int = 20, packed: DataFrame | None = None) -> DataFrame:
    """Bytes of the client protocol: hashes up, one answer bit per chunk down, new chunks up.

    packed: (stream_seq, chunk_no, packed_len) of a client that compresses what it sends; a chunk
    goes up as it is where that is shorter. Without it all do.
    """
    total = summarise(decisions)
    if packed is not None:
        sent = decisions.where("verdict = 'new'").join(packed, ["stream_seq", "chunk_no"], "left")
        total = total.drop("kept_bytes").crossJoin(sent.agg(F.coalesce(F.sum(F.least("len", "packed_len")), F.lit(0)).alias("kept_bytes")))
    hashes, answer = F.col("n_chunks") * digest, F.ceil(F.col("n_chunks") / 8)
    wire = hashes + answer + F.col("kept_bytes")
    return total.select(F.col("original_bytes").alias("raw"), hashes.alias("hashes_up"), answer.alias("answer_down"), F.col("kept_bytes").alias("chunks_up"), wire.alias("wire"), F.round(1 - wire / F.col("original_bytes"), 6).alias("saving"))
