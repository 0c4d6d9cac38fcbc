"""Whole groups out of sorted Arrow batches: one shuffle and sort, and no cost per group."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame

from .ship import ensure


def _starts(t: pa.Table | pa.RecordBatch, keys: list[str]) -> np.ndarray:
    """Rows at which a group begins."""
    new = np.zeros(t.num_rows, bool)
    new[0] = True
    for k in keys:
        c = t.column(t.schema.get_field_index(k))
        c = c.combine_chunks() if isinstance(c, pa.ChunkedArray) else c
        new[1:] |= pc.fill_null(pc.not_equal(c[1:], c[:-1]), False).to_numpy(zero_copy_only=False)
    return np.flatnonzero(new)


def whole_groups(it: Iterator[pa.RecordBatch], keys: list[str]) -> Iterator[tuple[pa.Table, np.ndarray]]:
    """Tables of whole groups with the rows at which groups begin, and the end."""
    rest: list[pa.RecordBatch] = []

    def done() -> tuple[pa.Table, np.ndarray]:
        t = pa.Table.from_batches(rest).combine_chunks()
        return t, np.append(_starts(t, keys), t.num_rows)

    for batch in it:
        if not batch.num_rows:
            continue
        last = int(_starts(batch, keys)[-1])
        if rest and last == 0:
            edge = pa.Table.from_batches([rest[-1].slice(rest[-1].num_rows - 1), batch.slice(0, 1)])
            if len(_starts(edge, keys)) > 1:
                yield done()
                rest.clear()
        if last:
            rest.append(batch.slice(0, last))
            yield done()
            rest.clear()
        rest.append(batch.slice(last))
    if rest:
        yield done()


def over_groups(df: DataFrame, keys: list[str], order: list[str], fn: Callable[[pa.Table, np.ndarray], pa.RecordBatch], schema: str, placed: bool = False) -> DataFrame:
    """fn gets sorted rows of whole groups and where they begin; its batches make the result. placed: the rows of a group
    are in one partition already, so they aren't shuffled again."""
    ensure(df.sparkSession)

    def run(it: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for t, at in whole_groups(it, keys):
            yield fn(t, at)

    return (df if placed else df.repartition(*keys)).sortWithinPartitions(*keys, *order).mapInArrow(run, schema)
