"""Mixture-controlled packing of token sequences (deficit round-robin)."""

from __future__ import annotations

import base64
import zlib
from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from segdedup.llm.common import checkpointed

WINDOW = 1024
#: Tokens that one packing task gets: packers = tokens / this, so their number follows the input.
PACKER_TOKENS = 2_000_000
#: Shorter pieces are put off until the source's deficit pays for so many tokens.
LEAST_PIECE = 128
END_ID = 0
#: Strings in a text that are one id each, as in the tokenizer's file.
SPECIAL = {"<|endoftext|>": 50256}

PIECES = "doc_id long, source string, start long, length long, ids_crc32 long, doc_tokens long, sequence_id long, offset long"


def vocabulary_path() -> str:
    from segdedup import _tokenizer_assets

    return _tokenizer_assets.path("byte_bpe_50k.tiktoken")


@lru_cache(maxsize=2)
def _encoding(path: str):
    from segdedup import _tokenizer_assets
    import tiktoken

    with open(path, "rb") as lines:
        ranks = {base64.b64decode(token): int(rank) for token, rank in map(bytes.split, lines)}
    return tiktoken.Encoding("packing", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=ranks, special_tokens=SPECIAL)


def token_ids(text: str | None, path: str) -> np.ndarray:
    """Ids of a whole text, then the end id; null counts as empty, a special string is its own id."""
    ids = _encoding(path).encode(text, allowed_special="all") if text else []
    return np.array([*ids, END_ID], np.uint16)


def tokenised(docs: DataFrame, path: str | None = None) -> DataFrame:
    """(doc_id, source, n_tokens, ids): ids are compressed little-endian 16-bit numbers."""
    path = path or vocabulary_path()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        import zstandard

        squeeze = zstandard.ZstdCompressor(level=1).compress
        for batch in batches:
            for at in range(0, batch.num_rows, 256):
                part = batch.slice(at, 256)
                counts, packed = [], []
                for text in part.column("text"):
                    ids = token_ids(text.as_py(), path)
                    counts.append(len(ids))
                    packed.append(squeeze(ids.tobytes()))
                yield pa.RecordBatch.from_arrays(
                    [part.column("doc_id"), part.column("source"), pa.array(counts, pa.int64()), pa.array(packed, pa.binary())],
                    names=["doc_id", "source", "n_tokens", "ids"],
                )

    plain = docs.select(F.col("doc_id").cast("long"), F.coalesce(F.col("source").cast("string"), F.lit("")).alias("source"), F.col("text").cast("string"))
    return plain.mapInArrow(run, "doc_id long, source string, n_tokens long, ids binary")


class _Queue:
    """The documents of one source, cut freely from the front."""

    def __init__(self, docs: list[tuple]):
        self.docs, self.at, self.start = docs, 0, 0

    def take(self, want: int) -> Iterator[tuple]:
        """Pieces of ``want`` tokens in all: (doc_id, start, length, crc, doc tokens)."""
        while want:
            doc_id, n, ids = self.docs[self.at]
            length = min(want, n - self.start)
            yield doc_id, self.start, length, zlib.crc32(ids[4 * self.start : 4 * (self.start + length)]), n
            want -= length
            self.start += length
            if self.start == n:
                self.docs[self.at] = None
                self.at, self.start = self.at + 1, 0


def pack_windows(queues: list[_Queue], left: np.ndarray, share: np.ndarray, owed: np.ndarray, window: int, least: int) -> Iterator[tuple]:
    """Deficit round-robin; yields (source index, window number, offset, piece).

    Each window adds its size, split by the shares of the sources that still have tokens,
    to the deficits. Sources whose deficit pays for a piece are served in turn, the turn
    moving by one each window; room that stays goes to the largest deficits, which may
    become negative. Deficits are never reset, so what one window owes a later one pays.
    """
    number, turn = 0, 0
    while left.any():
        alive = left > 0
        weight = np.where(alive, share, 0.0)
        if not weight.sum():
            weight = alive.astype(float)
        owed += window * weight / weight.sum()
        room, offset = window, 0
        ready = np.flatnonzero(alive & (owed >= np.minimum(left, least)))
        order = np.concatenate([ready[ready >= turn], ready[ready < turn]])
        served = [(s, min(int(owed[s]), int(left[s]))) for s in order]
        while room:
            if served:
                s, want = served.pop(0)
            elif left.any():
                s = int(np.argmax(np.where(left > 0, owed, -np.inf)))
                want = min(int(left[s]), max(least, int(owed[s])))
            else:
                break
            want = min(want, room, int(left[s]))
            if want <= 0:
                continue
            for piece in queues[s].take(want):
                yield s, number, offset, piece
                offset += piece[2]
            room -= want
            left[s] -= want
            owed[s] -= want
        number, turn = number + 1, (turn + 1) % len(queues)


def pack(docs: DataFrame, window: int = WINDOW, targets: dict[str, float] | None = None, path: str | None = None, packer_tokens: int = PACKER_TOKENS, least_piece: int = LEAST_PIECE) -> DataFrame:
    """Pack all documents into sequences of at most ``window`` tokens at target proportions.

    ``targets`` gives each source's weight (sources without one get none and fill what the
    others leave); by default a source's target is its share of all tokens, so that every
    window looks like the corpus. Documents are dealt to packers by a hash of their id, which
    spreads a hot source evenly. A packer starts with the deficits that the packers before it
    leave: their target minus their tokens, a running sum over one row per packer and source.
    Only the last window of a packer may be short. The ids are computed once and kept by a
    checkpoint.

    Defined results: null or empty text is one end id; null source is the source ''; a null
    doc_id is kept as null; repeated rows are packed one by one; an empty table gives no
    rows; other columns are ignored.
    """
    spark = docs.sparkSession
    tokens = checkpointed(tokenised(docs, path))
    shares = tokens.groupBy("source").agg(F.sum("n_tokens").alias("tokens"))
    total = shares.agg(F.sum("tokens")).first()[0] or 0
    packers = max(1, -(-total // packer_tokens))
    if targets is None:
        shares = shares.select("source", (F.col("tokens") / F.lit(float(max(total, 1)))).alias("share"))
    else:
        given = spark.createDataFrame([(k, float(v) / (sum(targets.values()) or 1.0)) for k, v in targets.items()], "source string, share double")
        shares = shares.join(given, "source", "left").select("source", F.coalesce("share", F.lit(0.0)).alias("share"))
    dealt = tokens.withColumn("packer", F.pmod(F.xxhash64("doc_id", F.crc32("ids")), F.lit(packers)))
    before = Window.partitionBy("source").orderBy("packer").rowsBetween(Window.unboundedPreceding, -1)
    owed = (
        dealt.groupBy("packer", "source").agg(F.sum("n_tokens").alias("own"))
        .withColumn("served", F.coalesce(F.sum("own").over(before), F.lit(0)))
        .join(shares, "source")
        .select(F.col("packer").alias("at_packer"), F.col("source").alias("name"), "share", (F.col("share") * F.col("packer") * F.lit(total / packers) - F.col("served")).alias("owed"))
    )

    def run(key: tuple, docs: pa.Table, mix: pa.Table) -> pa.Table:
        import zstandard

        expand = zstandard.ZstdDecompressor().decompress
        rows = sorted(zip(docs["source"].to_pylist(), docs["doc_id"].to_pylist(), docs["n_tokens"].to_pylist(), docs["ids"].to_pylist()), key=lambda r: (r[0], r[1] is None, r[1] or 0, r[3]))
        mixed = {s: (p, d) for s, p, d in zip(mix["name"].to_pylist(), mix["share"].to_pylist(), mix["owed"].to_pylist())}
        names, groups = [], []
        for source, doc_id, n, ids in rows:
            if not names or names[-1] != source:
                names.append(source)
                groups.append([])
            groups[-1].append((doc_id, n, np.frombuffer(expand(ids), "<u2").astype("<u4").tobytes()))
        left = np.array([sum(d[1] for d in g) for g in groups], np.int64)
        share, start = (np.array([mixed[s][i] for s in names], float) for i in (0, 1))
        made = list(pack_windows([_Queue(g) for g in groups], left, share, start, window, least_piece))
        packer = int(key[0].as_py())
        columns = zip(*((p[0], names[s], p[1], p[2], p[3], p[4], (packer << 32) | number, offset) for s, number, offset, p in made))
        kinds = [pa.int64(), pa.string(), *[pa.int64()] * 6]
        return pa.table([pa.array(c, k) for c, k in zip(columns, kinds)], names=[c.split()[0] for c in PIECES.split(", ")])

    return dealt.groupBy("packer").cogroup(owed.groupBy("at_packer")).applyInArrow(run, PIECES)
