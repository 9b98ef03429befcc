"""Work on bounded cells: rows of one cell stream through a Python kernel, cell by cell.

Cells are dealt by hash and sorted within partitions, so a task holds one cell at a
time however many it has; nothing is collected per group by Spark.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from boxdigest.llm.common import arrow_map


def by_cell(
    rows: DataFrame, keys: list[str], kernel: Callable[[tuple, pa.Table], dict[str, np.ndarray] | None], schema: str
) -> DataFrame:
    """Applies the kernel to the rows of each cell (integer keys, the first columns of rows)."""
    n, columns = len(keys), rows.columns
    if columns[:n] != keys:
        raise ValueError("the keys must be the first columns")
    names = [part.split()[0] for part in schema.split(",")]

    def streamed(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[pa.RecordBatch] = []
        current: tuple | None = None

        def done() -> Iterator[pa.RecordBatch]:
            made = kernel(current, pa.Table.from_batches(held)) if held else None
            if made is not None and len(made[names[0]]):
                yield pa.RecordBatch.from_arrays([pa.array(made[c]) for c in names], names)

        for batch in batches:
            if not batch.num_rows:
                continue
            values = [batch.column(i).to_numpy(zero_copy_only=False) for i in range(n)]
            changed = np.zeros(batch.num_rows, bool)
            changed[0] = True
            for v in values:
                changed[1:] |= v[1:] != v[:-1]
            starts = np.flatnonzero(changed)
            for a, b in zip(starts, [*starts[1:], batch.num_rows], strict=True):
                key = tuple(int(v[a]) for v in values)
                if key != current:
                    yield from done()
                    held.clear()
                    current = key
                held.append(batch.slice(a, b - a))
        yield from done()

    return arrow_map(rows.repartition(*keys).sortWithinPartitions(*keys), streamed, schema)


def star_edges(linked: np.ndarray, a: np.ndarray, b: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Edges (node, smallest reachable node) of the graph with links a[i] - b[j]; at most one for each node."""
    rows, cols = np.flatnonzero(linked.any(axis=1)), np.flatnonzero(linked.any(axis=0))
    if not len(rows):
        return np.empty(0, np.int64), np.empty(0, np.int64)
    links = linked[np.ix_(rows, cols)]
    ids_a, ids_b = a[rows], b[cols]
    left, right = ids_a.copy(), ids_b.copy()
    none = np.iinfo(np.int64).max
    while True:
        new_right = np.minimum(right, np.where(links, left[:, None], none).min(axis=0))
        new_left = np.minimum(left, np.where(links, new_right[None, :], none).min(axis=1))
        # a node may stand on both sides
        order = np.argsort(np.r_[ids_a, ids_b], kind="stable")
        nodes, values = np.r_[ids_a, ids_b][order], np.r_[new_left, new_right][order]
        first = np.flatnonzero(np.r_[True, nodes[1:] != nodes[:-1]])
        least = np.minimum.reduceat(values, first)
        where = nodes[first]
        new_left, new_right = least[np.searchsorted(where, ids_a)], least[np.searchsorted(where, ids_b)]
        if (new_left == left).all() and (new_right == right).all():
            away = where != least
            return where[away], least[away]
        left, right = new_left, new_right
