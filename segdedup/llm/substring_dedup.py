"""Removal of repeated passages: Rabin-Karp hashes of every window of 20 words."""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from segdedup.llm.common import Powers, checkpointed, mix, window_hashes, word_hashes

WIDTH = 20
#: Words of the part of a window that is its anchor.
ANCHOR = 5
_FIRST, _SECOND, _SHORT = Powers(0x9FB21C651E98DF25), Powers(0xD6E8FEB86659FD93), Powers(0xC2B2AE3D27D4EB4F)
#: Text bytes after which a task hands on what it has gathered.
GATHER_BYTES = 24 << 20
#: The same where each document's rows are listed apart.
LIST_BYTES = 1 << 20


def anchors(words: np.ndarray, width: int = WIDTH, length: int = ANCHOR) -> tuple[np.ndarray, np.ndarray]:
    """For every window its anchor, and where that starts.

    The anchor is the smallest hash of the runs of ``length`` words in the window, the first
    of equal ones. Two windows of equal words have equal anchors at different places, so a
    window is repeated only if its anchor's hash is the anchor at another place too.
    """
    short = window_hashes(words, min(length, width), _SHORT)
    span = width - min(length, width) + 1
    if len(short) < span:
        return np.zeros(0, np.uint64), np.zeros(0, np.int64)
    # smallest of a sliding span, by doubling
    low, at, have = short, np.arange(len(short)), 1
    while have < span:
        step = min(have, span - have)
        second = low[step:] < low[:-step]
        low, at, have = np.where(second, low[step:], low[:-step]), np.where(second, at[step:], at[:-step]), have + step
    return low, at


def anchor_places(words: np.ndarray, width: int = WIDTH) -> np.ndarray:
    """The hashes of a text's anchors, once for each place."""
    low, at = anchors(words, width)
    return low[np.flatnonzero(np.diff(at, prepend=-1))]


def window_keys(words: np.ndarray, width: int = WIDTH) -> tuple[np.ndarray, np.ndarray]:
    """Two independent hashes of every window, 64 and 32 bits."""
    with np.errstate(over="ignore"):
        second = mix(words ^ np.uint64(0x2545F4914F6CDD1D))
    return window_hashes(words, width, _FIRST), (window_hashes(second, width, _SECOND) >> np.uint64(32)).astype(np.uint32)


def runs(starts: np.ndarray, width: int) -> list[tuple[int, int]]:
    """Maximal intervals of words that windows at the given sorted starts cover."""
    if not len(starts):
        return []
    cut = np.flatnonzero(np.diff(starts) > width) + 1
    return [(int(part[0]), int(part[-1]) + width) for part in np.split(starts, cut)]


def _groups(rows: Iterator[tuple], size, most: int = GATHER_BYTES) -> Iterator[list[tuple]]:
    held, total = [], 0
    for row in rows:
        held.append(row)
        total += size(row)
        if total >= most:
            yield held
            held, total = [], 0
    if held:
        yield held


def _frames(rows: Iterator[tuple], names: str, kinds: tuple, most: int = 256) -> Iterator[pa.RecordBatch]:
    held = []
    for row in rows:
        held.append(row)
        if len(held) == most:
            yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*held), kinds)], names=names.split())
            held = []
    if held:
        yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*held), kinds)], names=names.split())


def _texts(batches: Iterator[pa.RecordBatch]) -> Iterator[tuple]:
    """(doc_id, words joined by one space, number of words) of every row."""
    for batch in batches:
        ids = batch.column("doc_id").to_pylist()
        for doc_id, text in zip(ids, batch.column("text")):
            words = (text.as_py() or "").encode().split()
            yield doc_id, b" ".join(words), len(words)


def _signed(x: np.ndarray) -> pa.Array:
    return pa.array(x.astype(np.uint64).view(np.int64))


def remove_repeats(docs: DataFrame, width: int = WIDTH, texts: bool = False) -> DataFrame:
    """Per document the words left after removing repeated windows: (doc_id, n_words, n_removed, kept_sha256, removed).

    ``removed``: the maximal intervals of removed words as start:end, comma-joined (null: all
    words or none). With ``texts`` also ``kept``: the words that stay, joined by one space, of
    the documents that lose some but not all. A window is repeated if its words also start
    earlier: in a document of smaller id, or earlier in the same one.

    1. A pass over the texts gives word counts and digests. All but the first document of a
       group with equal words are wholly repeated and go no further: each of their windows
       starts earlier in the first.
    2. Anchors (see ``anchors``) are counted in Spark, summed per task first. Windows whose
       anchor is unique can't be repeated, so only documents with a repeated anchor come back.
    3. Their windows at repeated anchors are hashed twice (64 and 32 bits) and ranked in
       Spark by hash; all but the first are repeated. A task sends only the first of its equal
       windows, since the others are repeated whatever the rest holds: a passage that a third
       of all rows share costs a row per task, not per copy.
    4. Repeated windows merge into maximal intervals, which are cut out.

    Defined results: null or empty text has no words and keeps all; a null doc_id counts as
    smaller than any other; rows that repeat a doc_id with other words are told apart by their
    digest, the smaller being earlier; rows equal in id and words are one document, with a
    result row each, of which none is removed for the other; other columns are ignored.
    """

    def scan(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        rows = ((doc_id, n, hashlib.sha256(kept).digest()) for doc_id, kept, n in _texts(batches))
        return _frames(rows, "doc_id n_words digest", (pa.int64(), pa.int64(), pa.binary()), 4096)

    def count_anchors(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for group in _groups(_texts(batches), lambda r: len(r[1])):
            own = [anchor_places(word_hashes(kept), width) for _, kept, n in group if n >= width]
            if own:
                values, counts = np.unique(np.concatenate(own), return_counts=True)
                yield pa.RecordBatch.from_arrays([_signed(values), pa.array(counts.astype(np.int64))], names=["anchor", "n"])

    def list_anchors(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for group in _groups(_texts(batches), lambda r: len(r[1]), LIST_BYTES):
            own = [np.unique(anchor_places(word_hashes(kept), width)) if n >= width else np.zeros(0, np.uint64) for _, kept, n in group]
            row = np.repeat(np.arange(len(own)), [len(a) for a in own])
            yield pa.RecordBatch.from_arrays([_signed(np.concatenate(own)), pa.array([r[0] for r in group], pa.int64()).take(pa.array(row))], names=["anchor", "doc_id"])

    def squeeze(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        import zstandard

        squeezed = zstandard.ZstdCompressor(level=3).compress
        rows = ((doc_id, hashlib.sha256(kept).digest(), squeezed(kept)) for doc_id, kept, n in _texts(batches) if n >= width)
        return _frames(rows, "doc_id digest packed", (pa.int64(), pa.binary(), pa.binary()))

    plain = docs.select(F.col("doc_id").cast("long"), F.col("text").cast("string"))
    seen = checkpointed(plain.mapInArrow(scan, "doc_id long, n_words long, digest binary"))
    # min() of a struct puts a null id first, as the order here does
    first = seen.where(F.col("n_words") >= width).groupBy("digest").agg(F.min(F.struct("doc_id")).alias("first"), F.count("*").alias("copies"))

    repeated = plain.mapInArrow(count_anchors, "anchor long, n long").groupBy("anchor").agg(F.sum("n").alias("n")).where("n > 1").select("anchor")
    marked = plain.mapInArrow(list_anchors, "anchor long, doc_id long").join(repeated, "anchor").groupBy("doc_id").agg(F.collect_set("anchor").alias("anchors"))
    firsts = first.select("digest", F.col("first.doc_id").alias("first_id"))
    wanted = marked.join(firsts, marked["doc_id"].eqNullSafe(firsts["first_id"])).select(firsts["first_id"].alias("doc_id"), firsts["digest"], "anchors")
    packed = plain.mapInArrow(squeeze, "doc_id long, digest binary, packed binary")
    some = packed.join(wanted.hint("shuffle_hash"), ["digest"]).where(packed["doc_id"].eqNullSafe(wanted["doc_id"])).select("digest", wanted["doc_id"], "packed", "anchors")
    rows, ids = seen.agg(F.count("doc_id"), F.count_distinct("doc_id")).first()
    some = checkpointed(some if rows == ids and seen.where("doc_id is null").limit(2).count() < 2 else some.dropDuplicates(["digest"]))

    def hashed(batches: Iterator[pa.RecordBatch]) -> Iterator[tuple]:
        """Per group of documents: their keys and starts of marked windows, sorted by key and place."""
        import zstandard

        expand = zstandard.ZstdDecompressor().decompress
        rows = ((d, i, expand(p), a) for b in batches for d, i, p, a in zip(*(b.column(c) for c in ("digest", "doc_id", "packed", "anchors"))) for d, i, p, a in [(d.as_py(), i.as_py(), p.as_py(), a.values.to_numpy().view(np.uint64))])
        for group in _groups(rows, lambda r: len(r[2])):
            group.sort(key=lambda r: (r[1] is not None, r[1] or 0, r[0]))
            parts = []
            for k, (_, _, text, own) in enumerate(group):
                words = word_hashes(text)
                at = np.flatnonzero(np.isin(anchors(words, width)[0], own))
                h1, h2 = window_keys(words, width)
                parts.append((h1[at], h2[at], np.full(len(at), k, np.int64), at))
            h1, h2, doc, at = (np.concatenate(c) for c in zip(*parts))
            order = np.lexsort((at, doc, h2, h1))
            h1, h2, doc, at = h1[order], h2[order], doc[order], at[order]
            again = np.zeros(len(h1), bool)
            again[1:] = (h1[1:] == h1[:-1]) & (h2[1:] == h2[:-1])
            yield group, h1, h2, doc, at, again

    def to_rank(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for group, h1, h2, doc, at, again in hashed(batches):
            new = ~again
            ids = pa.array([r[1] for r in group], pa.int64()).take(pa.array(doc[new]))
            digests = pa.array([r[0][:8] for r in group], pa.binary()).take(pa.array(doc[new]))
            whole = pa.RecordBatch.from_arrays([_signed(h1[new]), pa.array(h2[new].view(np.int32)), ids, digests, pa.array(at[new].astype(np.int32))], names=["h1", "h2", "doc_id", "tag", "start"])
            for i in range(0, whole.num_rows, 65536):
                yield whole.slice(i, 65536)

    def known(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for group, _, _, doc, at, again in hashed(batches):
            order = np.lexsort((at[again], doc[again]))
            doc, at = doc[again][order], at[again][order]
            cut = np.searchsorted(doc, np.arange(len(group) + 1))
            rows = ((group[k][1], group[k][0][:8], at[a:b].astype("<i4").tobytes()) for k, (a, b) in enumerate(zip(cut[:-1], cut[1:])) if b > a)
            yield from _frames(rows, "doc_id tag starts", (pa.int64(), pa.binary(), pa.binary()))

    keys = "h1 long, h2 int, doc_id long, tag binary, start int"
    place = Window.partitionBy("h1", "h2").orderBy("doc_id", "tag", "start")
    later = some.mapInArrow(to_rank, keys).withColumn("place", F.row_number().over(place)).where("place > 1")
    across = later.groupBy("doc_id", "tag").agg(F.collect_list("start").alias("across"))
    within = some.mapInArrow(known, "doc_id long, tag binary, starts binary")
    tagged = some.select("doc_id", F.substring("digest", 1, 8).alias("tag"), "digest", "packed")
    left, right = (df.select(F.col("doc_id").alias("at_id"), F.col("tag").alias("at_tag"), column) for df, column in ((across, "across"), (within, "starts")))
    same = tagged["doc_id"].eqNullSafe(F.col("at_id")) & (tagged["tag"] == F.col("at_tag"))
    holed = tagged.join(left, same, "left").drop("at_id", "at_tag").join(right, same, "left").select("digest", "packed", "across", "starts").where("across is not null or starts is not null")

    def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        import zstandard

        expand = zstandard.ZstdDecompressor().decompress

        def rows() -> Iterator[tuple]:
            for batch in batches:
                for digest, packed, far, own in zip(*(batch.column(c) for c in ("digest", "packed", "across", "starts"))):
                    parts = [far.values.to_numpy().astype(np.int64)] if far.is_valid else []
                    parts += [np.frombuffer(own.as_py(), "<i4").astype(np.int64)] if own.is_valid else []
                    spans = runs(np.unique(np.concatenate(parts)), width)
                    words = expand(packed.as_py()).split(b" ")
                    kept, at = [], 0
                    for a, b in spans:
                        kept += words[at:a]
                        at = b
                    kept = b" ".join(kept + words[at:])
                    yield digest.as_py(), sum(b - a for a, b in spans), hashlib.sha256(kept).hexdigest(), ",".join(f"{a}:{b}" for a, b in spans), kept.decode() if texts else None

        return _frames(rows(), "digest cut sha removed kept", (pa.binary(), pa.int64(), pa.string(), pa.string(), pa.string()))

    lost = holed.mapInArrow(cut, "digest binary, cut long, sha string, removed string, kept string")

    facts = first.where("copies > 1").select("digest", "first").join(lost, "digest", "full_outer")
    own = seen.join(facts, "digest", "left").withColumn("later", F.col("first").isNotNull() & ~F.col("doc_id").eqNullSafe(F.col("first.doc_id")))
    later_one, hole = F.col("later"), F.col("cut").isNotNull()
    result = own.select(
        "doc_id",
        "n_words",
        F.when(later_one, F.col("n_words")).when(hole, F.col("cut")).otherwise(F.lit(0).cast("long")).alias("n_removed"),
        F.when(later_one, F.sha2(F.lit(""), 256)).when(hole, F.col("sha")).otherwise(F.lower(F.hex("digest"))).alias("kept_sha256"),
        F.when(later_one, F.lit(None)).otherwise(F.col("removed")).alias("removed"),
        *([F.when(~later_one, F.col("kept")).alias("kept")] if texts else []),
    )
    return result

