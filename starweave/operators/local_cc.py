"""Components of an edge set that fits one task: union-find as array operations.

All trees are hooked and flattened at once (a root takes the least label it meets, then paths are
halved until flat), which keeps the inner loop in numpy; equals union by minimum with path compression.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

LABELS = "hi long, lo long"


def flatten(label: np.ndarray) -> np.ndarray:
    while True:
        up = label[label]
        if np.array_equal(up, label):
            return label
        label = up


def union(label: np.ndarray, a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Merge the flat forest ``label`` (each entry names its root, roots are minima) over the links a-b."""
    while True:
        x, y = label[a], label[b]
        apart = x != y
        if not apart.any():
            return label
        a, b, x, y = a[apart], b[apart], x[apart], y[apart]
        np.minimum.at(label, np.maximum(x, y), np.minimum(x, y))
        label = flatten(label)


def least_reachable(hi: np.ndarray, lo: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Every node of the edges, ascending, and the least node reachable from it."""
    nodes, index = np.unique(np.concatenate((hi, lo)), return_inverse=True)
    label = union(np.arange(len(nodes)), index[: len(hi)], index[len(hi) :])
    return nodes, nodes[label]


def stars(batches):
    """Arrow task: all edges of the task in, (node, least reachable) without the roots out."""
    held = [(b.column(0).to_numpy(zero_copy_only=False), b.column(1).to_numpy(zero_copy_only=False)) for b in batches if b.num_rows]
    if held:
        nodes, roots = least_reachable(*(np.concatenate(x) for x in zip(*held)))
        inner = nodes != roots
        yield pa.RecordBatch.from_arrays([pa.array(nodes[inner], pa.int64()), pa.array(roots[inner], pa.int64())], names=["hi", "lo"])


def local_cc(edges: DataFrame) -> DataFrame:
    """Stars (node, least reachable node) of a bounded edge set, in one task. The caller has checked its size."""
    return edges.select("hi", "lo").coalesce(1).mapInArrow(stars, LABELS)
