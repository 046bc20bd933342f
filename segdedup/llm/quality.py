"""Quality classifier: a convolutional network over bytes, written in numpy."""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

CHUNK, WIDTH, STRIDE = 512, 8, 2
#: Chunks overlap by a filter's width, so that no window of a document falls between two.
STEP = CHUNK - WIDTH
#: Bounds of the sample that is fitted: documents of each class, chunks of each of them.
SAMPLE_PER_CLASS, SAMPLE_CHUNKS = 1200, 12
FILTERS, EPOCHS, BATCH, RATE, DECAY, SEED = 16, 6, 32, 0.02, 1e-4, 11


def chunk_matrix(data: bytes) -> np.ndarray:
    """All chunks of a text, (n, CHUNK) bytes, the last one padded with zeros; one chunk for an empty text."""
    n = max(1, -(-(len(data) - WIDTH) // STEP))
    padded = np.zeros((n - 1) * STEP + CHUNK, np.uint8)
    padded[: len(data)] = np.frombuffer(data, np.uint8)
    return np.lib.stride_tricks.sliding_window_view(padded, CHUNK)[::STEP]


def _sigmoid(x: np.ndarray) -> np.ndarray:
    return 1.0 / (1.0 + np.exp(-np.clip(x, -40, 40)))


@dataclass
class ByteNet:
    """filters (WIDTH, 256, f): weight of each byte at each place; head: on the largest and the mean chunk maximum."""

    filters: np.ndarray
    bias: np.ndarray
    head: np.ndarray
    offset: float

    @classmethod
    def fresh(cls, seed: int = SEED, filters: int = FILTERS) -> ByteNet:
        random = np.random.default_rng(seed)
        return cls(random.normal(0, 0.15, (WIDTH, 256, filters)).astype(np.float32), np.zeros(filters, np.float32), random.normal(0, 0.1, 2 * filters).astype(np.float32), 0.0)

    def pair_tables(self) -> np.ndarray:
        """The filters by pairs of bytes, which halves the look-ups of a window."""
        t = self.filters
        return np.stack([(t[k][:, None, :] + t[k + 1][None, :, :]).reshape(65536, -1) for k in range(0, WIDTH, 2)])

    def chunk_maxima(self, chunks: np.ndarray, tables: np.ndarray, where: bool = False):
        """Largest response of each filter in each chunk, and with ``where`` its window."""
        pairs = chunks[:, 0::2].astype(np.uint16) * np.uint16(256) + chunks[:, 1::2]
        n = pairs.shape[1] - len(tables) + 1
        answer = tables[0].take(pairs[:, :n], axis=0)
        for k in range(1, len(tables)):
            answer += tables[k].take(pairs[:, k : k + n], axis=0)
        if where:
            at = answer.argmax(axis=1)
            return np.take_along_axis(answer, at[:, None, :], 1)[:, 0] + self.bias, at
        return answer.max(axis=1) + self.bias

    def pooled(self, maxima: np.ndarray, starts: np.ndarray) -> np.ndarray:
        """Per document: the maximum and the mean over its chunks."""
        maxima = np.maximum(maxima, 0)
        sizes = np.diff(np.append(starts, len(maxima)))[:, None]
        return np.hstack([np.maximum.reduceat(maxima, starts), np.add.reduceat(maxima, starts) / sizes])

    def scores(self, texts: list[bytes], tables: np.ndarray | None = None, block: int = 128) -> np.ndarray:
        tables = self.pair_tables() if tables is None else tables
        parts, starts, n = [], [], 0
        for text in texts:
            chunks = chunk_matrix(text)
            starts.append(n)
            n += len(chunks)
            parts.append(chunks)
        maxima = np.empty((n, len(self.bias)), np.float32)
        held, count, at = [], 0, 0

        def flush() -> None:
            nonlocal held, count, at
            if held:
                maxima[at : at + count] = self.chunk_maxima(np.concatenate(held), tables)
                at, held, count = at + count, [], 0

        for chunks in parts:
            for i in range(0, len(chunks), block):
                held.append(chunks[i : i + block])
                count += len(held[-1])
                if count >= block:
                    flush()
        flush()
        return _sigmoid(self.pooled(maxima, np.array(starts)).astype(np.float64) @ self.head.astype(np.float64) + self.offset)

    def fit(self, samples: list[np.ndarray], labels: np.ndarray, epochs: int = EPOCHS, rate: float = RATE, seed: int = SEED) -> ByteNet:
        """Adam on the logistic loss; the gradient of a maximum goes to its window alone."""
        random, names = np.random.default_rng(seed), ("filters", "bias", "head")
        moments = {k: (np.zeros_like(getattr(self, k)), np.zeros_like(getattr(self, k))) for k in names}
        f, step, total = len(self.bias), 0, max(1, epochs * -(-len(samples) // BATCH))
        for _ in range(epochs):
            order = random.permutation(len(samples))
            for i in range(0, len(order), BATCH):
                own = order[i : i + BATCH]
                starts = np.cumsum([0, *(len(samples[j]) for j in own[:-1])])
                chunks, truth = np.concatenate([samples[j] for j in own]), labels[own]
                maxima, at = self.chunk_maxima(chunks, self.pair_tables_small(), where=True)
                pooled = self.pooled(maxima, starts)
                slip = (_sigmoid(pooled @ self.head + self.offset) - truth) / len(own)
                doc = np.repeat(np.arange(len(own)), np.diff(np.append(starts, len(chunks))))
                size = np.bincount(doc)[doc][:, None]
                back = slip[doc, None] * ((np.maximum(maxima, 0) == pooled[doc, :f]) * self.head[:f] + self.head[f:] / size) * (maxima > 0)
                slope = np.zeros_like(self.filters)
                rows, columns = np.nonzero(back)
                for k in range(WIDTH):
                    np.add.at(slope[k], (chunks[rows, at[rows, columns] * STRIDE + k], columns), back[rows, columns])
                step += 1
                pace = rate * (1 - step / (total + 1))
                self.offset -= pace * float(slip.sum())
                for name, g in (("filters", slope + DECAY * self.filters), ("bias", back.sum(0)), ("head", pooled.T @ slip + DECAY * self.head)):
                    m, v = moments[name]
                    m += 0.1 * (g - m)
                    v += 0.001 * (g * g - v)
                    getattr(self, name)[...] -= (pace * (m / (1 - 0.9**step)) / (np.sqrt(v / (1 - 0.999**step)) + 1e-8)).astype(np.float32)
        return self

    pair_tables_small = pair_tables


def held_out(doc_id) -> F.Column:
    """Rows that no label is learned from."""
    return F.crc32(doc_id.cast("string").cast("binary")) % 3 == 1


def fit_quality(docs: DataFrame, labels: DataFrame, per_class: int = SAMPLE_PER_CLASS, chunks: int = SAMPLE_CHUNKS) -> ByteNet | None:
    """Fit on a bounded sample: the first ``per_class`` labelled ids of each class in hash order.

    Of a sampled document evenly spaced chunks from its whole length are cut on the executors,
    so at most 2 * per_class * chunks * CHUNK bytes reach the driver: of rows that repeat a
    doc_id the one with the smallest chunks counts. None without both classes.
    """
    usable = labels.where(F.col("doc_id").isNotNull() & F.col("quality").isin(0, 1) & ~held_out(F.col("doc_id"))).select(F.col("doc_id").cast("long"), F.col("quality").cast("int")).distinct()
    ids = None
    for kind in (0, 1):
        part = usable.where(F.col("quality") == kind).orderBy(F.xxhash64("doc_id"), "doc_id").limit(per_class)
        ids = part if ids is None else ids.unionByName(part)

    def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            cuts = []
            for text in batch.column("text"):
                every = chunk_matrix((text.as_py() or "").encode())
                cuts.append(every[np.unique(np.linspace(0, len(every) - 1, min(chunks, len(every))).astype(int))].tobytes())
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), batch.column("quality"), pa.array(cuts, pa.binary())], names=["doc_id", "quality", "chunks"])

    # the sample has a proven bound of 2 * per_class ids
    cuts = docs.select(F.col("doc_id").cast("long"), "text").join(F.broadcast(ids), "doc_id").mapInArrow(cut, "doc_id long, quality int, chunks binary")
    found = cuts.groupBy("doc_id", "quality").agg(F.min("chunks").alias("chunks")).collect()
    found.sort(key=lambda r: (r.doc_id, r.quality, r.chunks))
    if len({r.quality for r in found}) < 2:
        return None
    samples = [np.frombuffer(r.chunks, np.uint8).reshape(-1, CHUNK) for r in found]
    return ByteNet.fresh().fit(samples, np.array([r.quality for r in found], np.float32))


def score_quality(docs: DataFrame, net: ByteNet | None, doc_id: str = "doc_id", text: str = "text") -> DataFrame:
    """Every row with ``score`` (0 to 1), from its whole text.

    Defined results: null text scores as empty; without a net (no labels of both classes)
    every score is 0.5; repeated rows are scored alike; other columns are left out.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        tables = None if net is None else net.pair_tables()
        for batch in batches:
            for at in range(0, batch.num_rows, 256):
                part = batch.slice(at, 256)
                texts = [(t.as_py() or "").encode() for t in part.column(text)]
                values = np.full(len(texts), 0.5) if net is None else net.scores(texts, tables)
                yield pa.RecordBatch.from_arrays([part.column(doc_id), pa.array(values, pa.float64())], names=["doc_id", "score"])

    return docs.select(F.col(doc_id).cast("long").alias(doc_id), F.col(text).cast("string").alias(text)).mapInArrow(run, "doc_id long, score double")


def keep_good(docs: DataFrame, net: ByteNet | None, threshold: float = 0.5) -> DataFrame:
    """The rows whose score reaches the threshold, all columns unchanged, in one pass without a shuffle.

    Defined results: null text scores as empty; without a net all rows stay; repeated rows stay
    or go together; an empty table gives no rows; other columns pass through.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        tables = None if net is None else net.pair_tables()
        for batch in batches:
            for at in range(0, batch.num_rows, 256):
                part = batch.slice(at, 256)
                if net is not None:
                    good = net.scores([(t.as_py() or "").encode() for t in part.column("text")], tables) >= threshold
                    part = part.filter(pa.array(good))
                yield part

    return docs.mapInArrow(run, docs.schema)
