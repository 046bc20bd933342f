"""Exact top-k inner products over an impact-ordered index, score at a time."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from segdedup.llm.common import shuffle_width

SCALE = 256
#: Vectors of an index block, which a task holds; queries that pass by one copy of it, one batch at a time.
INDEX_BLOCK, QUERY_BLOCK = 8192, 65_536
#: Impacts are quantised to about so many levels each way.
LEVELS = 12
#: Looks for the proof, evenly spread over the segments.
LOOKS = 10
K = 5


def quantised(vectors: DataFrame, id_column: str = "vec_id", vector: str = "embedding") -> DataFrame:
    """(vec_id, v): floor(256 * x) of every component; rows without a usable vector go.

    A vector that is null or holds a null or non-finite component takes no part; an empty one
    scores 0 with all. One with a component whose floor needs over 32 bits takes no
    part either, since scores of such vectors leave 64 bits. Rows that repeat an id count once, with the smallest
    of their vectors.
    """
    x = F.transform(F.col(vector), lambda c: c.cast("double"))
    usable = F.forall(vector, lambda c: c.isNotNull() & ~F.isnan(c) & (F.abs(c.cast("double") * SCALE) < float(1 << 31)))
    rows = vectors.where(F.col(id_column).isNotNull() & F.col(vector).isNotNull()).where(usable)
    return rows.select(F.col(id_column).cast("long").alias("vec_id"), F.transform(x, lambda c: F.floor(c * SCALE)).alias("v")).groupBy("vec_id").agg(F.min("v").alias("v"))


class ImpactIndex:
    """Posting segments of one block: for each dimension, ids by quantised impact level.

    A component v is level * step + rest with -(step // 2) <= rest < step - step // 2, so a
    segment's impact on a query component q is q * level * step, segments of level 0 add
    nothing, and the rests add within a range of (step - 1) * abs(q), for every vector alike.
    """

    def __init__(self, ids: np.ndarray, v: np.ndarray):
        self.ids, self.v = ids, v
        self.most = int(np.abs(v).max(initial=1))
        self.step = max(1, -(-self.most // LEVELS))
        levels = (v + self.step // 2) // self.step
        n, self.dims = v.shape
        order = np.argsort(levels, axis=0, kind="stable")
        postings, self.dim, self.level, self.first = [], [], [], []
        for d in range(self.dims):
            own = levels[order[:, d], d]
            cuts = np.flatnonzero(np.diff(own, prepend=own[0] - 1, append=own[-1] + 1))
            self.first.append(len(postings))
            for a, b in zip(cuts[:-1], cuts[1:]):
                postings.append(np.ascontiguousarray(order[a:b, d], np.intp))
                self.dim.append(d)
                self.level.append(int(own[a]))
        self.dim, self.level, self.first = np.array(self.dim), np.array(self.level, np.int64), np.array(self.first)
        self.postings, self.sizes = postings, np.array([len(p) for p in postings])
        self.exact = v.astype(np.float64)  # products of whole numbers, exact below 2 ** 53

    def top(self, query: np.ndarray, own_id: int, k: int) -> tuple[np.ndarray, np.ndarray, int]:
        """Ids and scores of the k best rows but the query's own; segments worked off.

        Segments go in order of falling absolute impact. After some, a vector's score lies
        between its sum plus the least, and plus the most, that the open segments of each
        dimension can still add. Work stops once the vectors whose upper bound reaches the
        k-th largest lower bound are few enough to rescore, which is a proof that no other
        vector belongs to the result; else all segments are worked off. All possible
        members are then scored exactly.
        """
        impact = query[self.dim] * self.level * self.step
        order = np.argsort(-np.abs(impact), kind="stable")
        total, postings = np.zeros(len(self.ids), np.int64), self.postings
        rest = (self.step - 1) * int(np.abs(query).sum())  # between the least and the most that all rests add
        mine = np.flatnonzero(self.ids == own_id)
        rows = len(self.ids) - len(mine)
        if rows == 0:
            return self.ids[:0], total[:0], 0
        few, open_, at = max(4 * k, rows // 64), impact.copy(), 0
        possible = np.arange(len(self.ids))
        for look in range(1, LOOKS + 1):
            end = look * len(order) // LOOKS
            # segments without impact add nothing; a vector may stand in several of the others
            due = order[at:end][impact[order[at:end]] != 0]
            if len(due):
                rows_of = np.concatenate([postings[s] for s in due.tolist()])
                if self.small(query):
                    total += np.bincount(rows_of, np.repeat(impact[due], self.sizes[due]), len(total)).astype(np.int64)
                else:
                    np.add.at(total, rows_of, np.repeat(impact[due], self.sizes[due]))
            open_[order[at:end]] = 0
            at = end
            # a worked-off segment leaves nothing open, so 0 is among what its dimension may add
            spread = rest + int(np.maximum.reduceat(open_, self.first).clip(min=0).sum() - np.minimum.reduceat(open_, self.first).clip(max=0).sum())
            if look < LOOKS and spread > int(total.max()) - int(total.mean()):
                continue  # then about half the vectors could still be members
            seen = total.copy()
            seen[mine] = np.iinfo(np.int64).min // 2
            kth = np.partition(seen, len(seen) - min(k, rows))[len(seen) - min(k, rows)]
            possible = np.flatnonzero(seen + spread >= kth)
            if len(possible) <= few:
                break
        possible = possible[possible != mine[0]] if len(mine) else possible
        exact = np.rint(self.exact[possible] @ query.astype(np.float64)).astype(np.int64) if self.small(query) else self.v[possible] @ query
        best = np.lexsort((self.ids[possible], -exact))[:k]
        return self.ids[possible][best], exact[best], at

    def small(self, query: np.ndarray) -> bool:
        """Sums stay exact in floating point."""
        return 2.0 * self.most * float(np.abs(query).sum()) < 2.0**52


def _matrix(ids: pa.ChunkedArray, rows: pa.ChunkedArray) -> tuple[np.ndarray, np.ndarray]:
    """Ids and vectors, shorter ones padded with zeros."""
    rows = rows.combine_chunks()
    if isinstance(rows, pa.ChunkedArray):
        rows = pa.concat_arrays(rows.chunks)
    sizes = np.diff(rows.offsets.to_numpy())
    out = np.zeros((len(sizes), max(1, int(sizes.max()))), np.int64)
    out[np.arange(out.shape[1]) < sizes[:, None]] = rows.flatten().to_numpy()
    return ids.to_numpy().astype(np.int64), out


def _cells(batches: Iterator[pa.RecordBatch]) -> Iterator[tuple[tuple, pa.RecordBatch]]:
    """((cell, asks), rows) in the order they come."""
    for batch in batches:
        if batch.num_rows:
            cell, asks = batch.column("cell").to_numpy(), batch.column("asks").to_numpy(zero_copy_only=False)
            cuts = np.flatnonzero(np.append(True, (cell[1:] != cell[:-1]) | (asks[1:] != asks[:-1])))
            for a, b in zip(cuts, np.append(cuts[1:], len(cell))):
                yield (int(cell[a]), bool(asks[a])), batch.slice(a, b - a)


def top_k(vectors: DataFrame, queries: DataFrame, k: int = K) -> DataFrame:
    """The k best candidates of every query: (query_id, rank, vec_id, score).

    vectors, queries: (vec_id, v) as ``quantised`` gives them. Score: integer inner product
    (64-bit; a shorter vector counts as padded with zeros). Ties go to the smaller vec_id.
    A task holds one index block; the queries come to it, in Arrow batches, so the index itself
    is copied only once per QUERY_BLOCK queries. Components travel as 16- or 32-bit numbers
    where all of them fit. The k best rows per query and block are merged by a ranking per
    query. A query without candidates has no row; empty tables give none.
    """
    largest = F.max(F.greatest(F.coalesce(F.array_max("v"), F.lit(0)), -F.coalesce(F.array_min("v"), F.lit(0)) - 1))
    rows, most = vectors.agg(F.count("*"), largest).first()
    asked, most_asked = queries.agg(F.count("*"), largest).first()
    high = max(most or 0, most_asked or 0)
    kind = "array<smallint>" if high < 1 << 15 else "array<int>"
    blocks, parts = max(1, -(-rows // INDEX_BLOCK)), max(1, -(-asked // QUERY_BLOCK))
    v, number = F.col("v").cast(kind).alias("v"), F.pmod(F.xxhash64("vec_id"), F.lit(blocks if blocks > 1 else 1))
    index = vectors.select("vec_id", v, F.lit(False).alias("asks"), number.alias("block"), F.explode(F.sequence(F.lit(0).cast("long"), F.lit(parts - 1).cast("long"))).alias("part"))
    part = F.pmod(F.xxhash64("vec_id", F.lit("part")), F.lit(parts))
    wanted = queries.select("vec_id", v, F.lit(True).alias("asks"), part.alias("part"), F.explode(F.sequence(F.lit(0).cast("long"), F.lit(blocks - 1).cast("long"))).alias("block"))
    both = index.unionByName(wanted).select((F.col("block") * parts + F.col("part")).alias("cell"), "asks", "vec_id", "v")
    width = int(min(blocks * parts, 64 * shuffle_width(vectors.sparkSession)))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        at, held, found = None, [], None
        for (cell, asks), part in _cells(batches):
            if cell != at:
                at, held, found = cell, [], None
            if not asks:
                held.append(part)
                continue
            if found is None and held:
                own = pa.Table.from_batches(held)
                found, held = ImpactIndex(*_matrix(own["vec_id"].combine_chunks(), own["v"])), []
            if found is None:
                continue
            out: list[tuple] = []
            names, vectors = _matrix(part.column("vec_id"), pa.chunked_array([part.column("v")]))
            for query_id, q in zip(names.tolist(), vectors):
                query = np.zeros(max(len(q), found.dims), np.int64)
                query[: len(q)] = q
                best, scores, _ = found.top(query[: found.dims], query_id, k)
                out += [(query_id, int(i), int(s)) for i, s in zip(best, scores)]
            columns = list(zip(*out)) or [(), (), ()]
            yield pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in columns], names=["query_id", "vec_id", "score"])

    placed = both.repartitionById(width, F.pmod("cell", F.lit(width)).cast("int")).sortWithinPartitions("cell", "asks", "vec_id")
    near = placed.mapInArrow(run, "query_id long, vec_id long, score long")
    best = Window.partitionBy("query_id").orderBy(F.desc("score"), "vec_id")
    return near.withColumn("rank", F.row_number().over(best)).where(F.col("rank") <= k).select("query_id", "rank", "vec_id", "score")
