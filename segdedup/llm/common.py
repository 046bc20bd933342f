"""Helpers shared by the operators: reading, checkpoints, word hashes, components."""

from __future__ import annotations

import tempfile

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

#: A word is a run of anything but these (fixed value of the contracts).
WORD = r"[^\x20\x09-\x0D]+"
#: A runtime setting of Spark 4.1, read when a frame is made.
_TIDY = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"
#: Narrow rows (up to some hundred bytes) of one file of a checkpoint.
ROWS_PER_FILE = 200_000
#: Text bytes that one vectorised step works on; longer texts are cut at white space.
STEP_BYTES = 1 << 20


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def checkpointed(df: DataFrame, rows: int | None = None, per_file: int = ROWS_PER_FILE) -> DataFrame:
    """Cut the lineage with a reliable checkpoint in the cluster's shared folder.

    ``rows``: about how many there are at most, where that is known; then they are written to
    as many files as ROWS_PER_FILE asks for and not to one per shuffle partition.

    The folder named by ``spark.checkpoint.dir`` is used; only where the session
    names none (local tests) is a temporary one set. Once the rows are there, the shuffle
    files that led to them are removed, instead of when the driver happens to collect garbage:
    an operator with many steps then holds the files of one step.
    """
    conf = df.sparkSession.conf
    context = df.sparkSession.sparkContext
    if context.getCheckpointDir() is None:
        shared = context.getConf().get("spark.checkpoint.dir")
        if shared is None and not context.master.startswith("local["):
            raise RuntimeError("spark.checkpoint.dir must name a folder that all executors share")
        context.setCheckpointDir(shared or tempfile.mkdtemp(prefix="segdedup-checkpoints-"))
    before = conf.get(_TIDY, "false")
    conf.set(_TIDY, "true")
    try:
        whole = df.select("*") if rows is None else df.coalesce(max(1, -(-rows // per_file)))
        return whole.checkpoint(eager=True)
    finally:
        conf.set(_TIDY, before)


def shuffle_width(spark: SparkSession) -> int:
    return max(1, int(spark.conf.get("spark.sql.shuffle.partitions")))


# ----------------------------------------------------------------- hashes in numpy


def _splitmix(n: int, seed: int) -> np.ndarray:
    """n fixed pseudo-random 64-bit values."""
    with np.errstate(over="ignore"):
        return mix(np.arange(1, n + 1, dtype=np.uint64) * np.uint64(0x9E3779B97F4A7C15) + np.uint64(seed))


def mix(x: np.ndarray) -> np.ndarray:
    """The finaliser of splitmix64, on whole arrays."""
    with np.errstate(over="ignore"):
        x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
        x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
        return x ^ (x >> np.uint64(31))


class Powers:
    """Powers of an odd base modulo 2**64 and of its inverse, grown as needed."""

    def __init__(self, base: int):
        self.base, self.inverse = base, pow(base, -1, 1 << 64)
        self.up = self.down = np.ones(1, np.uint64)

    def to(self, n: int) -> tuple[np.ndarray, np.ndarray]:
        if len(self.up) < n:
            size = max(n, 2 * len(self.up))
            with np.errstate(over="ignore"):
                for name, base in (("up", self.base), ("down", self.inverse)):
                    steps = np.full(size, base, np.uint64)
                    steps[0] = 1
                    setattr(self, name, np.cumprod(steps, dtype=np.uint64))
        return self.up[:n], self.down[:n]


_SPACE = np.zeros(256, bool)
_SPACE[[0x20, 0x09, 0x0A, 0x0B, 0x0C, 0x0D]] = True
_BYTES = _splitmix(256, 0x5EED)
_BYTE_POWERS = Powers(0xD1B54A32D192ED03)


def _hash_step(data: bytes) -> np.ndarray:
    a = np.frombuffer(data, np.uint8)
    n = len(a)
    space = np.ones(n + 2, np.int8)
    space[1:-1] = _SPACE[a]
    edge = np.diff(space)
    starts, ends = np.flatnonzero(edge == -1), np.flatnonzero(edge == 1)
    up, down = _BYTE_POWERS.to(n + 1)
    total = np.zeros(n + 1, np.uint64)
    with np.errstate(over="ignore"):
        np.cumsum(_BYTES[a] * up[:n], out=total[1:])
        h = (total[ends] - total[starts]) * down[starts]
        return mix(h + (ends - starts).astype(np.uint64) * np.uint64(0xA0761D6478BD642F))


def word_hashes(data: bytes) -> np.ndarray:
    """64-bit hashes of a text's words, in order; works in bounded steps on long texts."""
    if len(data) <= STEP_BYTES:
        return _hash_step(data)
    parts, at = [], 0
    while at < len(data):
        end = at + STEP_BYTES
        if end < len(data):
            cut = max(data.rfind(c, at, end) for c in (b" ", b"\t", b"\n", b"\x0b", b"\x0c", b"\r"))
            if cut < at:  # a word longer than a step
                cuts = [x for c in (b" ", b"\t", b"\n", b"\x0b", b"\x0c", b"\r") if (x := data.find(c, end)) >= 0]
                cut = min(cuts, default=len(data) - 1)
            end = cut + 1
        parts.append(_hash_step(data[at:end]))
        at = end
    return np.concatenate(parts)


def window_hashes(words: np.ndarray, width: int, powers: Powers) -> np.ndarray:
    """Rabin-Karp hashes, modulo 2**64, of every run of ``width`` word hashes."""
    n = len(words) - width + 1
    if n <= 0:
        return np.zeros(0, np.uint64)
    up, down = powers.to(len(words) + 1)
    total = np.zeros(len(words) + 1, np.uint64)
    with np.errstate(over="ignore"):
        np.cumsum(words * up[: len(words)], out=total[1:])
        return mix((total[width:] - total[:n]) * down[:n])


# ----------------------------------------------------------------- components


def connected_components(edges: DataFrame, rows: int | None = None, a: str = "a", b: str = "b", rounds: int = 60) -> DataFrame:
    """Components of an undirected graph: (vertex, component), component = smallest vertex.

    Alternating large and small stars on the edge list: each round is two aggregations
    and joins, so the work follows the number of edges, and chains shrink geometrically.
    Lineage is cut by a checkpoint each round. Only vertices with an edge appear.
    ``rows``: about how many edges there are, if known.
    """
    now = checkpointed(edges.select(F.greatest(a, b).alias("v"), F.least(a, b).alias("m")).where("v != m").distinct(), rows)
    before, count = None, now.count()
    # few edges stay in one partition, where grouping and joining move nothing
    near = (lambda df: df.coalesce(1)) if count <= ROWS_PER_FILE else (lambda df: df)
    now = near(now)
    for _ in range(rounds):
        both = near(now.unionByName(now.select(F.col("m").alias("v"), F.col("v").alias("m"))))
        low = both.groupBy("v").agg(F.min("m").alias("low")).select("v", F.least("v", "low").alias("low"))
        large = both.join(low, "v").where("m > v").select(F.col("m").alias("v"), F.col("low").alias("m"))
        large = large.where("v != m").distinct()
        low = large.groupBy("v").agg(F.min("m").alias("low"))
        small = large.join(low, "v").where("m != low").select(F.col("m").alias("v"), F.col("low").alias("m"))
        now = near(checkpointed(near(small.unionByName(low.select("v", F.col("low").alias("m")))).distinct(), count))
        state = now.agg(F.count("*"), F.sum(F.xxhash64("v", "m").cast("decimal(38,0)"))).first()
        if state == before:
            break
        before = state
    else:
        raise RuntimeError(f"components did not settle in {rounds} rounds")
    return now.select(F.col("v").alias("vertex"), F.col("m").alias("component"))
