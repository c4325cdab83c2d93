"""Static releases without noise: a coarse-first tree over many sets in one task, by arithmetic on arrays.

A node of the tree is a prefix of its sets' paths, so nodes are told apart by numbers that are refined step by step; no path row, name or cut is
made for any of them. Sets come with the level from which on all sets of their nodes are in the task; nodes above it are counted elsewhere.
"""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

from dpset.config import ReleaseConfig
from dpset.functions.taxonomy import Taxonomy

#: Items of sets that are walked together, if their groups allow it.
ITEMS_TOGETHER = 400_000
#: The leaves that a walk lets through.
LEAVES = "items array<int>, nc double, theta double"


def internal(tax: Taxonomy, level: int, ordinal: np.ndarray) -> np.ndarray:
    """Taxonomy.internal_count of nodes of one level."""
    end = np.minimum(tax.n, (ordinal + 1) * tax.fan_out**level)
    out = np.zeros(len(ordinal), np.int64)
    for j in range(1, level + 1):
        out += -(-end // tax.fan_out**j) - ordinal * tax.fan_out ** (level - j)
    return out


def thresholds(eps: np.ndarray, c: float, budget: float, cfg: ReleaseConfig) -> np.ndarray:
    """budget.theta of nodes that are visited once."""
    scale, alpha = math.sqrt(2.0) * c * cfg.sensitivity, eps * budget
    return scale * (1 / alpha) if cfg.scheme == "mean" else scale / alpha


def leaves(items: np.ndarray, sizes: np.ndarray, cnt: np.ndarray, whole_from: np.ndarray, tax: Taxonomy, budget: float, cfg: ReleaseConfig) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Of sets (sorted items, one after the other): the row of one set of each leaf that is reached and passes, the leaf's count and threshold.

    Nodes that expand a level up to ``whole_from`` are counted and judged here; those above are taken to be established.
    """
    n_sets, f = len(sizes), tax.fan_out
    node, reached = np.zeros(n_sets, np.int64), np.arange(n_sets)
    n_internal, rest = np.full(n_sets, tax.total_internal, np.int64), np.full(n_sets, 0.5)
    items, owner = items.astype(np.int64), np.repeat(np.arange(n_sets), sizes)
    alive = np.ones(n_sets, bool)
    for level in range(tax.height, 0, -1):
        lower = items // f ** (level - 1)
        new = np.ones(len(lower), bool)
        new[1:] = (lower[1:] != lower[:-1]) | (owner[1:] != owner[:-1])
        lower, of = lower[new], owner[new]
        upper = lower // f
        first = np.ones(len(lower), bool)
        first[1:] = (upper[1:] != upper[:-1]) | (of[1:] != of[:-1])
        last = np.append(first[1:], True)
        # What an expansion adds to the internal nodes that are left.
        more = internal(tax, level - 1, lower) - np.where(first, internal(tax, level, upper), 0)
        length = np.bincount(of, minlength=n_sets)
        start = np.cumsum(length) - length
        left = n_internal.copy()
        # Numbers are dense again at each level; those of a place follow those of the places before, at which shorter sets have ended.
        distinct, node[reached] = np.unique(node[reached], return_inverse=True)
        numbers = len(distinct)
        some, place = reached, 0
        while len(some):
            at = start[some] + place
            # The children of a node come one by one; the last of them closes it.
            key = (node[some] * tax.level_width(level - 1) + lower[at]) * 2 + last[at]
            distinct, number = np.unique(key, return_inverse=True)
            node[some] = number + numbers
            numbers += len(distinct)
            left[some] += more[at]
            closed = last[at]
            sets = some[closed]
            inner = left[sets] > 0
            if inner.any():
                before = n_internal[sets]
                counts = np.bincount(number, cnt[some], len(distinct))[number[closed]]
                fails = inner & (whole_from[sets] >= level) & (counts < thresholds(rest[sets] / before, cfg.c1, budget, cfg))
                alive[sets[fails]] = False
                rest[sets[inner]] *= 1 - 1 / before[inner]
            n_internal[sets] = left[sets]
            place += 1
            some = some[(length[some] > place) & alive[some]]
        reached = reached[alive[reached]]
    _, one, leaf = np.unique(node[reached], return_index=True, return_inverse=True)
    count = np.bincount(leaf, cnt[reached], len(one))
    theta = thresholds(0.5 + rest[reached[one]], cfg.c2, budget, cfg)
    passes = count >= theta
    return reached[one][passes], count[passes], theta[passes]


def walked(batches: Iterator[pa.RecordBatch], tax: Taxonomy, budget: float, cfg: ReleaseConfig) -> Iterator[pa.RecordBatch]:
    """batches: key, level, items, cnt in the order of the keys; sets of one group share a key. Rows of LEAVES come out."""
    for t in _whole_groups(batches):
        col = lambda k: t.column(t.schema.get_field_index(k))  # noqa: E731, B023
        rows, count, theta = leaves(np.asarray(col("items").flatten()), np.asarray(col("items").value_lengths()), np.asarray(col("cnt")).astype(np.float64), np.asarray(col("level")), tax, budget, cfg)
        yield pa.record_batch([col("items").take(pa.array(rows)), pa.array(count, pa.float64()), pa.array(theta, pa.float64())], names=["items", "nc", "theta"])


def _whole_groups(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Fewer, larger batches that hold whole groups."""
    some: list[pa.RecordBatch] = []
    held, end = 0, None
    for batch in batches:
        if not batch.num_rows:
            continue
        keys = np.asarray(batch.column(batch.schema.get_field_index("key")))
        weight = pc.sum(pc.list_value_length(batch.column(batch.schema.get_field_index("items")))).as_py()
        if some and held + weight > ITEMS_TOGETHER:
            # The last place at which a group begins; 0 if it does with the batch.
            changes = np.flatnonzero(keys != np.concatenate([[end], keys[:-1]]))
            if len(changes):
                cut = int(changes[-1])
                yield _joined([*some, batch.slice(0, cut)])
                some, held, batch = [], 0, batch.slice(cut)
                weight = pc.sum(pc.list_value_length(batch.column(batch.schema.get_field_index("items")))).as_py()
        some.append(batch)
        held, end = held + weight, keys[-1]
    if some:
        yield _joined(some)


def _joined(batches: list[pa.RecordBatch]) -> pa.RecordBatch:
    return pa.Table.from_batches(batches).combine_chunks().to_batches()[0]
