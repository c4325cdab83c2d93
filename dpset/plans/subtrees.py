"""Whole subtrees in one task: what is below an open node is counted, drawn and judged there, level after level, without a job for each.

A subtree comes as its node and the sets that reach it. Children are named by the bits of the split's children, so sets meet their child by
arithmetic on arrays; many subtrees are walked together. Equals the levels of ``replay`` draw for draw.
"""

from __future__ import annotations

import hashlib
import math
from bisect import bisect_left
from collections.abc import Callable, Iterator
from dataclasses import dataclass
from functools import lru_cache

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

from dpset.config import ReleaseConfig
from dpset.functions.noise import leading_bits, uniforms
from dpset.functions.taxonomy import LEVEL, Taxonomy

#: Subtrees (and rows of their sets) that are walked together.
NODES_TOGETHER, ROWS_TOGETHER = 256, 50_000
#: Bytes of batches that become one.
_BYTES_TOGETHER = 16 << 20
#: Draws that are made together.
_DRAWS = 1 << 14
#: One row a leaf and run.
LEAVES = "run int, cut array<bigint>, value array<double>"


@dataclass
class Sets:
    """Sets as flat arrays: items with their ends, the node of each set, and one entry a set and step."""

    items: np.ndarray
    ends: np.ndarray
    node: np.ndarray
    of: np.ndarray
    step: np.ndarray
    cnt: np.ndarray

    def take(self, keep: np.ndarray, node: np.ndarray) -> Sets:
        """Of some sets (a flag each), below other nodes."""
        sizes = np.diff(self.ends, prepend=0)
        some = keep[self.of]
        return Sets(self.items[np.repeat(keep, sizes)], np.cumsum(sizes[keep]), node[keep], (np.cumsum(keep) - 1)[self.of[some]], self.step[some], self.cnt[some])


@dataclass
class Split:
    """A node's expansion: children are pre, some of the codes, post."""

    level: int
    at: int
    pre: list[int]
    codes: list[int]
    post: list[int]
    leaf: bool

    def cut(self, mask: int) -> list[int]:
        return [*self.pre, *(c for i, c in enumerate(self.codes) if mask >> i & 1), *self.post]


@dataclass
class Open:
    """An open inner node: its place among the children that hold records (or -1), its parent's place and its mask."""

    real: int
    parent: int
    mask: int
    key: str
    cut: list[int]
    n_internal: int
    rest: float
    above: np.ndarray


def split_of(cut: list[int], tax: Taxonomy) -> Split:
    """Coarse first: the first node of the highest level."""
    level = cut[-1] >> 40
    place = bisect_left(cut, level * LEVEL)
    at = cut[place] & (LEVEL - 1)
    first = at * tax.fan_out
    last = min(first + tax.fan_out, tax.level_width(level - 1))
    codes = [(level - 1) * LEVEL + o for o in range(first, last)]
    others = cut[:place] + cut[place + 1 :]
    p = bisect_left(others, codes[0])
    return Split(level, at, others[:p], codes, others[p:], level == 1 and place == len(cut) - 1)


def internal(tax: Taxonomy) -> Callable[[int], int]:
    """Taxonomy.internal_count of a code, outside Spark."""

    @lru_cache(1 << 16)
    def count(code: int) -> int:
        k, o, f = code >> 40, code & (LEVEL - 1), tax.fan_out
        end = min(tax.n, (o + 1) * f**k)
        return sum(-(-end // f**j) - o * f ** (k - j) for j in range(1, k + 1))

    return count


def names(s: Split) -> list[str]:
    """node_id of every child, by mask from 1."""
    subsets = [""]
    for c in s.codes:
        subsets += [f"{x},{c}" if x else str(c) for x in subsets]
    pre = "".join(f"{c}," for c in s.pre)
    post = "".join(f",{c}" for c in s.post)
    return [hashlib.md5(f"{pre}{x}{post}".encode()).hexdigest() for x in subsets[1:]]


def _hexes(keys: list[str]) -> np.ndarray:
    return np.frombuffer("".join(keys).encode(), np.uint8).reshape(len(keys), 32)


def masks(s: Sets, some: np.ndarray | None, level: np.ndarray, at: np.ndarray, tax: Taxonomy) -> np.ndarray:
    """The child's mask of sets (all, or those with a flag): a bit for each child of the split that covers an item."""
    sizes = np.diff(s.ends, prepend=0)
    items, node = s.items, s.node
    if some is not None:
        items, node, sizes = items[np.repeat(some, sizes)], node[some], sizes[some]
    if not len(node):
        return np.zeros(0, np.int64)
    powers = tax.fan_out ** np.arange(tax.height + 1, dtype=np.int64)
    q = items // np.repeat(powers[level[node] - 1], sizes)
    bit = q - np.repeat(at[node] * tax.fan_out, sizes)
    inside = (bit >= 0) & (bit < tax.fan_out)
    ones = np.where(inside, np.left_shift(np.int64(1), np.where(inside, bit, 0)), 0)
    return np.bitwise_or.reduceat(ones, np.cumsum(sizes) - sizes)


class Walk:
    def __init__(self, tax: Taxonomy, cfg: ReleaseConfig, budgets: np.ndarray, methods: list[str], reread: bool, only_last: bool, judge: Callable, chunk: int, least: tuple[float, float]) -> None:
        self.tax, self.cfg, self.budgets, self.methods, self.reread, self.judge, self.chunk, self.least = tax, cfg, budgets, methods, reread, judge, chunk, least
        self.runs, self.steps = budgets.shape
        self.last_only = [only_last and m != "separate" for m in methods]
        self.internal = internal(tax)
        self.bits = [min(max(0, math.floor((1 - math.exp(-x) / 2) * (1 << 32)) - 1), (1 << 32) - 1) for x in least]

    def counts(self, s: Sets, splits: list[Split]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Of the children that hold records: their code (node, mask), counts by step; and the child of each set."""
        level, at = np.array([x.level for x in splits]), np.array([x.at for x in splits])
        base = s.node << self.tax.fan_out
        ids, child = np.unique(base + masks(s, None, level, at, self.tax), return_inverse=True)
        shape = len(ids), self.steps
        if not self.reread:
            n = np.bincount(child[s.of] * self.steps + s.step, s.cnt, shape[0] * shape[1]).reshape(shape)
            return ids, n.astype(np.int64), child
        # Every step takes all sets up to it again.
        n = np.zeros(shape, np.int64)
        for i in range(self.steps):
            entries = s.step <= i
            some = np.zeros(len(s.ends), bool)
            some[s.of[entries]] = True
            where = np.zeros(len(s.ends), np.int64)
            where[some] = np.searchsorted(ids, base[some] + masks(s, some, level, at, self.tax))
            n[:, i] = np.bincount(where[s.of[entries]], s.cnt[entries], len(ids))
        return ids, n, child

    def draws(self, text: np.ndarray, steps: list[np.ndarray]) -> np.ndarray:
        """Noise of scale 1 of nodes (by their keys) at the given steps of each; 0 at others."""
        z = np.zeros((len(text), self.steps))
        row, step = np.repeat(np.arange(len(text)), [len(x) for x in steps]), np.concatenate(steps)
        order = np.argsort(step, kind="stable")
        row, step = row[order], step[order]
        for i in np.unique(step):
            mine = row[step == i]
            for k in range(0, len(mine), _DRAWS):
                part = mine[k : k + _DRAWS]
                u = uniforms(f"{self.cfg.secret}|{i}|".encode(), text[part])
                z[part, i] = -np.sign(u - 0.5) * np.log(1 - 2 * np.abs(u - 0.5))
        return z

    def absent(self, keys: list[list[str]], splits: list[Split], steps: list[np.ndarray]) -> list[tuple[int, int]]:
        """(node, mask) of children with a draw that may pass in an open step of the node."""
        sizes = [len(k) for k in keys]
        text = _hexes([x for k in keys for x in k])
        least = np.repeat(np.array([self.bits[s.leaf] for s in splits], np.uint32), sizes)
        first = np.cumsum(sizes) - sizes
        passes = np.zeros(len(text), bool)
        open_at: dict[int, list[int]] = {}
        for k, some in enumerate(steps):
            for i in some.tolist():
                open_at.setdefault(i, []).append(k)
        for i, nodes in open_at.items():
            prefix, rows = f"{self.cfg.secret}|{i}|".encode(), np.concatenate([np.arange(first[k], first[k] + sizes[k]) for k in nodes])
            for x in range(0, len(rows), _DRAWS):
                part = rows[x : x + _DRAWS]
                passes[part] |= leading_bits(prefix, text[part]) >= least[part]
        found = np.flatnonzero(passes)
        node = np.searchsorted(first, found, side="right") - 1
        return list(zip(node.tolist(), (found - first[node] + 1).tolist(), strict=True))

    def level(self, cuts: list[list[int]], splits: list[Split], parent_n: np.ndarray, parent_rest: np.ndarray, above: np.ndarray, ids: np.ndarray, n_real: np.ndarray, front: list[Open]) -> Iterator[pa.RecordBatch]:
        """Children of nodes: leaves come out, open nodes are added to front. above: the packed classes of each node; ids, n_real: code (node, mask; in order) and counts of the children that hold records."""
        owner, real_mask = ids >> self.tax.fan_out, ids & ((1 << self.tax.fan_out) - 1)
        for a in range(0, len(cuts), NODES_TOGETHER):
            b = min(a + NODES_TOGETHER, len(cuts))
            classes = np.unpackbits(above[a:b], axis=1, count=self.runs * self.steps).reshape(b - a, self.runs, self.steps).astype(bool)
            steps = [np.flatnonzero(x) for x in classes.any(axis=1)]
            lo, hi = np.searchsorted(owner, [a, b])
            real = list(zip((owner[lo:hi] - a).tolist(), real_mask[lo:hi].tolist(), strict=True))
            if self.cfg.phantoms != "none":
                keys = [names(s) for s in splits[a:b]]
                has = set(real)
                every = real + [x for x in self.absent(keys, splits[a:b], steps) if x not in has]
                name = [keys[k][m - 1] for k, m in every]
            else:
                every = real
                name = [hashlib.md5(",".join(map(str, splits[a + k].cut(m))).encode()).hexdigest() for k, m in every]
            for x in range(0, len(every), self.chunk):
                part = every[x : x + self.chunk]
                k = np.array([p[0] for p in part])
                n = np.zeros((len(part), self.steps), np.int64)
                got = max(0, min(len(real) - x, len(part)))
                n[:got] = n_real[lo + x : lo + x + got]
                z = self.draws(_hexes(name[x : x + self.chunk]), [steps[i] for i in k])
                leaf, up_n, up_rest = np.array([splits[a + i].leaf for i in k]), parent_n[a + k], parent_rest[a + k]
                eps = np.where(leaf, 0.5 + up_rest, up_rest / up_n)
                on, value = self.judge(n, z, eps, np.where(leaf, self.least[1], self.least[0]), classes[k], self.budgets, self.methods, self.cfg, self.reread)
                for j in np.flatnonzero(~leaf & on.any(axis=(1, 2))).tolist():
                    s, m = splits[a + part[j][0]], part[j][1]
                    left = int(up_n[j]) - self.internal(s.level * LEVEL + s.at) + sum(self.internal(c) for i, c in enumerate(s.codes) if m >> i & 1)
                    front.append(Open(lo + x + j if j < got else -1, a + part[j][0], m, name[x + j], s.cut(m), left, float(up_rest[j] * (1 - 1 / up_n[j])), np.packbits(on[j].reshape(-1))))
                shown = ~np.isnan(value)
                for r in np.flatnonzero(self.last_only):
                    shown[:, r, :-1] = False
                node, run = np.nonzero(leaf[:, None] & shown.any(axis=2))
                if len(node):
                    values = [value[j, r, -1:] if self.last_only[r] else value[j, r] for j, r in zip(node, run, strict=True)]
                    cut_of = {j: splits[a + part[j][0]].cut(part[j][1]) for j in set(node.tolist())}
                    flat = np.concatenate(values)
                    lists = pa.ListArray.from_arrays(pa.array(np.cumsum([0, *map(len, values)]), pa.int32()), pa.array(flat, pa.float64(), mask=np.isnan(flat)))
                    yield pa.record_batch([pa.array(run, pa.int32()), pa.array([cut_of[j] for j in node.tolist()], pa.list_(pa.int64())), lists], names=["run", "cut", "value"])

    def below(self, cuts: list[list[int]], parent_n: np.ndarray, parent_rest: np.ndarray, above: np.ndarray, sets: Sets) -> Iterator[pa.RecordBatch]:
        """Everything below nodes."""
        while len(cuts):
            splits = [split_of(c, self.tax) for c in cuts]
            ids, n_real, child = self.counts(sets, splits)
            front: list[Open] = []
            yield from self.level(cuts, splits, parent_n, parent_rest, above, ids, n_real, front)
            goes_on = np.full(len(ids), -1)
            for i, x in enumerate(front):
                if x.real >= 0:
                    goes_on[x.real] = i
            cuts, parent_n, parent_rest = [x.cut for x in front], np.array([x.n_internal for x in front], np.int64), np.array([x.rest for x in front])
            above = np.stack([x.above for x in front]) if front else above
            to = goes_on[child]
            sets = sets.take(to >= 0, to)


#: Many sets of one node in a row: items, the size of each set, its step and count.
SETS = {"items": np.int32, "sizes": np.int32, "steps": np.int32, "cnts": np.int64}
PACKED = "parent_key string, mask bigint, " + ", ".join(f"{k} binary" for k in SETS)
UNPACKED = "node_key string, cut array<bigint>, items array<int>, step int, cnt bigint"


def _binary(values: np.ndarray, ends: np.ndarray) -> pa.Array:
    """A row for each stretch of numbers, as their bytes."""
    offsets = np.concatenate([[0], ends]) * values.itemsize
    return pa.Array.from_buffers(pa.binary(), len(ends), [None, pa.py_buffer(offsets.astype(np.int32)), pa.py_buffer(np.ascontiguousarray(values))])


def _numbers(column: pa.Array, kind: type) -> np.ndarray:
    """The numbers of all rows of _binary."""
    data = column.buffers()[2]
    if not len(column) or data is None:
        return np.zeros(0, kind)
    offsets = np.frombuffer(column.buffers()[1], np.int32)[column.offset : column.offset + len(column) + 1]
    return np.frombuffer(data, np.uint8)[offsets[0] : offsets[-1]].view(kind)


def _one(column: pa.ChunkedArray) -> pa.Array:
    column = column.combine_chunks()
    return column if isinstance(column, pa.Array) else pa.concat_arrays(column.chunks)


def _held(t: pa.Table | pa.RecordBatch) -> np.ndarray:
    """Sets in each row."""
    return np.asarray(pc.fill_null(pc.binary_length(t.column(t.schema.get_field_index("sizes"))), 0)).astype(np.int64) // SETS["sizes"]().itemsize


def _sets(rows: list[pa.Table], node: list[int]) -> Sets:
    """rows: tables of packed sets, of one node each."""
    if not rows:
        none = np.zeros(0, np.int64)
        return Sets(none, none, none, none, none, none)
    t = pa.concat_tables(rows)
    items, sizes, steps, cnts = (_numbers(_one(t.column(k)), kind) for k, kind in SETS.items())
    of = np.repeat(np.array(node, np.int64), [x.num_rows for x in rows])
    return Sets(items.astype(np.int64), np.cumsum(sizes, dtype=np.int64), np.repeat(of, _held(t)), np.arange(len(sizes)), steps.astype(np.int64), cnts)


def _arrived(batch: pa.RecordBatch, tax: Taxonomy) -> tuple[Sets, list[str], list[Split]]:
    """Sets (items, step, cnt) with the node that each has reached; without node_key and cut, the root."""
    col = lambda k: batch.column(batch.schema.get_field_index(k))
    if "node_key" in batch.schema.names:
        at = col("node_key").dictionary_encode()
        node, keys = np.asarray(at.indices).astype(np.int64), at.dictionary.to_pylist()
        cuts = col("cut").take(pa.array(np.unique(node, return_index=True)[1])).to_pylist()
    else:
        node, keys, cuts = np.zeros(batch.num_rows, np.int64), [hashlib.md5(str(tax.root).encode()).hexdigest()], [[tax.root]]
    items = col("items")
    return (
        Sets(np.asarray(items.flatten()).astype(np.int64), np.cumsum(np.asarray(items.value_lengths()), dtype=np.int64), node, np.arange(batch.num_rows), np.asarray(col("step")).astype(np.int64), np.asarray(col("cnt")).astype(np.int64)),
        keys, [split_of(c, tax) for c in cuts],
    )


def _together(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Fewer, larger batches: each of them makes a row of counts for each child that it reaches."""
    some: list[pa.RecordBatch] = []
    for batch in batches:
        if batch.num_rows:
            some.append(batch)
        if sum(b.num_rows for b in some) >= ROWS_TOGETHER or sum(b.nbytes for b in some) >= _BYTES_TOGETHER:
            yield from pa.Table.from_batches(some).combine_chunks().to_batches()
            some = []
    if some:
        yield from pa.Table.from_batches(some).combine_chunks().to_batches()


#: A child (of node_key, by its mask) with its sets (one for each step), and its counts in some steps.
COUNTS = "node_key string, mask bigint, held bigint, steps array<int>, cnts array<bigint>"


def counted(batches: Iterator[pa.RecordBatch], make: Callable[[], Walk]) -> Iterator[pa.RecordBatch]:
    """Partial counts of the children that sets (as in _arrived) go to."""
    walk = make()
    for batch in _together(batches):
        sets, keys, splits = _arrived(batch, walk.tax)
        ids, n, child = walk.counts(sets, splits)
        row, step = np.nonzero(n)
        ends = pa.array(np.cumsum([0, *np.bincount(row, minlength=len(ids))]), pa.int32())
        lists = lambda x, t: pa.ListArray.from_arrays(ends, pa.array(x, t))  # noqa: E731, B023
        yield pa.record_batch(
            [pa.array(keys, pa.string()).take(pa.array(ids >> walk.tax.fan_out)), pa.array(ids & ((1 << walk.tax.fan_out) - 1)), pa.array(np.bincount(child[sets.of], minlength=len(ids)), pa.int64()), lists(step, pa.int32()), lists(n[row, step], pa.int64())],
            names=["node_key", "mask", "held", "steps", "cnts"],
        )


def packed(batches: Iterator[pa.RecordBatch], tax: Taxonomy) -> Iterator[pa.RecordBatch]:
    """Sets by the child that they go to: a row of many for each child, so that joins and shuffles deal with few rows."""
    for batch in _together(batches):
        sets, keys, splits = _arrived(batch, tax)
        child = (sets.node << tax.fan_out) + masks(sets, None, np.array([s.level for s in splits]), np.array([s.at for s in splits]), tax)
        order = np.argsort(child, kind="stable")
        ids, first = np.unique(child[order], return_index=True)
        last = np.append(first[1:], len(order))
        sizes = np.diff(sets.ends, prepend=0)
        begins, sizes = (sets.ends - sizes)[order], sizes[order]
        ends = np.cumsum(sizes)
        items = sets.items[np.repeat(begins - (ends - sizes), sizes) + np.arange(len(sets.items))]
        some = dict(zip(SETS, (items, sizes, sets.step[order], sets.cnt[order]), strict=True))
        columns = [_binary(some[k].astype(kind), ends[last - 1] if k == "items" else last) for k, kind in SETS.items()]
        yield pa.record_batch([pa.array(keys, pa.string()).take(pa.array(ids >> tax.fan_out)), pa.array(ids & ((1 << tax.fan_out) - 1)), *columns], names=["parent_key", "mask", *SETS])


def unpacked(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """A row a set again, of rows with their node_key and cut."""
    for batch in batches:
        col = lambda k: batch.column(batch.schema.get_field_index(k))  # noqa: E731, B023
        row = pa.array(np.repeat(np.arange(batch.num_rows), _held(batch)))
        items, sizes, steps, cnts = (_numbers(col(k), kind) for k, kind in SETS.items())
        lists = pa.ListArray.from_arrays(pa.array(np.cumsum(np.append(0, sizes)), pa.int32()), pa.array(items))
        whole = pa.record_batch([col("node_key").take(row), col("cut").take(row), lists, pa.array(steps), pa.array(cnts)], names=["node_key", "cut", "items", "step", "cnt"])
        for at in range(0, whole.num_rows, ROWS_TOGETHER):
            yield whole.slice(at, ROWS_TOGETHER)


#: One row an open node (run is null), and one row a leaf and run.
FOUND = "parent_key string, mask bigint, node_key string, cut array<bigint>, held bigint, n_internal bigint, rest double, above binary, run int, value array<double>"
_FIELDS = [("parent_key", pa.string()), ("mask", pa.int64()), ("node_key", pa.string()), ("cut", pa.list_(pa.int64())), ("held", pa.int64()), ("n_internal", pa.int64()), ("rest", pa.float64()), ("above", pa.binary()), ("run", pa.int32()), ("value", pa.list_(pa.float64()))]
#: Rows of counts that are judged together.
_COUNTS_TOGETHER = 20_000


def judged(batches: Iterator[pa.RecordBatch], make: Callable[[], Walk]) -> Iterator[pa.RecordBatch]:
    """batches: sorted by node_key, of each open node first its own row (cut is not null), then the partial counts of its children. Rows of FOUND come out."""
    walk = make()
    for nodes, rows, of in _groups(batches, ["mask", "held", "steps", "cnts"], _COUNTS_TOGETHER, lambda t: t.num_rows):
        cuts = [x["cut"] for x in nodes]
        ids, n, held = np.zeros(0, np.int64), np.zeros((0, walk.steps), np.int64), np.zeros(0, np.int64)
        if rows:
            t = pa.concat_tables(rows).combine_chunks()
            col = lambda k: t.column(k).combine_chunks()  # noqa: E731, B023
            node = np.repeat(np.array(of, np.int64), [x.num_rows for x in rows])
            ids, child = np.unique((node << walk.tax.fan_out) + np.asarray(col("mask")), return_inverse=True)
            held = np.zeros(len(ids), np.int64)
            np.add.at(held, child, np.asarray(col("held")))
            n = np.zeros((len(ids), walk.steps), np.int64)
            np.add.at(n, (np.repeat(child, np.asarray(col("steps").value_lengths())), np.asarray(col("steps").flatten())), np.asarray(col("cnts").flatten()))
        front: list[Open] = []
        above = np.stack([np.frombuffer(x["above"], np.uint8) for x in nodes])
        for leaves in walk.level(cuts, [split_of(c, walk.tax) for c in cuts], np.array([x["n_internal"] for x in nodes], np.int64), np.array([x["rest"] for x in nodes]), above, ids, n, front):
            yield pa.record_batch([leaves.column(leaves.schema.get_field_index(k)) if k in ("run", "cut", "value") else pa.nulls(leaves.num_rows, kind) for k, kind in _FIELDS], names=[k for k, _ in _FIELDS])
        if front:
            out = [(nodes[x.parent]["node_key"], x.mask, x.key, x.cut, int(held[x.real]) if x.real >= 0 else 0, x.n_internal, x.rest, x.above.tobytes(), None, None) for x in front]
            yield pa.record_batch([pa.array(list(c), kind) for c, (_, kind) in zip(zip(*out, strict=True), _FIELDS, strict=True)], names=[k for k, _ in _FIELDS])


def walked(batches: Iterator[pa.RecordBatch], make: Callable[[], Walk]) -> Iterator[pa.RecordBatch]:
    """batches: sorted by node_key, of each open node first its own row (cut is not null), then its packed sets. One row a leaf and run comes out."""
    walk = make()
    for nodes, rows, of in _groups(batches, list(SETS), ROWS_TOGETHER, lambda t: int(_held(t).sum())):
        above = np.stack([np.frombuffer(x["above"], np.uint8) for x in nodes])
        yield from walk.below([x["cut"] for x in nodes], np.array([x["n_internal"] for x in nodes], np.int64), np.array([x["rest"] for x in nodes]), above, _sets(rows, of))


def _groups(batches: Iterator[pa.RecordBatch], columns: list[str], most: int, weight: Callable[[pa.Table], int]) -> Iterator[tuple[list[dict], list[pa.Table], list[int]]]:
    """Some nodes (whose rows together weigh little more than ``most``, or one), tables of the rows that follow them, and the node of each table."""
    nodes: list[dict] = []
    rows: list[pa.Table] = []
    of: list[int] = []
    held = 0
    for batch in batches:
        starts = np.flatnonzero(np.asarray(batch.column(batch.schema.get_field_index("cut")).is_valid()))
        table = pa.Table.from_batches([batch]).select(columns)
        ends = [*starts.tolist(), batch.num_rows]
        if ends[0] and nodes:
            rows.append(table.slice(0, ends[0]))
            of.append(len(nodes) - 1)
            held += weight(rows[-1])
        for s, e in zip(ends, ends[1:], strict=False):
            if len(nodes) >= NODES_TOGETHER or held >= most:
                yield nodes, rows, of
                nodes, rows, of, held = [], [], [], 0
            nodes += batch.slice(s, 1).select(["node_key", "cut", "n_internal", "rest", "above"]).to_pylist()
            if e > s + 1:
                rows.append(table.slice(s + 1, e - s - 1))
                of.append(len(nodes) - 1)
                held += weight(rows[-1])
    if nodes:
        yield nodes, rows, of
