"""Ordered passes over groups: the one place where rows need an order in Python."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def ordered(df: DataFrame, key: str, *order: str) -> DataFrame:
    """Rows of a key together in one partition, in order."""
    return df.repartition(key).sortWithinPartitions(key, *order)


def gathered(df: DataFrame, key: str, *order: str) -> DataFrame:
    """``ordered``, but rows move only where Spark does not know that those of a key stand together.

    A window over the key asks for both, and its column ``place`` keeps it in the plan. For groups
    that fit a task, since a window holds one.
    """
    return df.withColumn("place", F.row_number().over(Window.partitionBy(key).orderBy(*order)))


def runs(batches: Iterator[pa.RecordBatch], key: str) -> Iterator[tuple[object, pa.RecordBatch]]:
    """(key, rows): consecutive rows of one key; a long group comes in several parts."""
    for batch in batches:
        if not batch.num_rows:
            continue
        keys = batch.column(key).to_numpy(zero_copy_only=False)
        cuts = np.flatnonzero(np.append(True, keys[1:] != keys[:-1]))
        for a, b in zip(cuts, np.append(cuts[1:], len(keys))):
            yield keys[a], batch.slice(a, b - a)


def whole_groups(batches: Iterator[pa.RecordBatch], key: str) -> Iterator[tuple[object, pa.Table]]:
    """(key, all its rows); for groups that are bounded."""
    held: list[pa.RecordBatch] = []
    last = None
    for k, part in runs(batches, key):
        if held and k != last:
            yield last, pa.Table.from_batches(held)
            held = []
        held.append(part)
        last = k
    if held:
        yield last, pa.Table.from_batches(held)


def check_order(values: np.ndarray, before: int | None) -> int:
    """Raise unless the values grow, from the last one seen."""
    if len(values) and ((before is not None and values[0] <= before) or (np.diff(values) <= 0).any()):
        raise ValueError("rows of a group came out of order")
    return int(values[-1]) if len(values) else before


def fold(df: DataFrame, key: str, order: tuple[str, ...], function: Callable, schema: str, deal: Callable = ordered) -> DataFrame:
    return deal(df, key, *order).mapInArrow(function, schema)
