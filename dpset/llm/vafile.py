"""Exact top-k search by inner product over a vector-approximation file.

The file holds, for blocks of BLOCK vectors, one cell number (a byte) for each dimension and the cells' place and width.
The middle of a vector's cell gives its inner product with a query up to half a cell in each dimension: one dense product
bounds all scores of a block from both sides.

1. Equal vectors are one entry with the k + 1 smallest of their ids: no other can be among a query's k best.
2. Blocks of queries meet all blocks of cells. The data blocks are dealt over at most DEALS tasks for each block of queries, which
   sees its queries once and then the cells, block by block, keeping each query's k largest lower bounds. An entry stays a
   candidate while its upper bound reaches the kth of them. No exact vector travels here.
3. The kth largest lower bound over all tasks, an aggregate by query, drops most of the candidates.
4. Exact vectors are read in the order of the bounds: the first FIRST of each query; their kth score is certain to be
   reached, so after it only candidates whose bound reaches that score are read.

Scores are exact: products of whole numbers in 64-bit integers or doubles where they fit, else in Python's integers. A score
outside the range of a long is ranked by its true value and reported as the nearest long. Components above 2**40 have no
cell: such a vector is a candidate of every query, and such a query takes every vector.

Defined results: vectors that are null, or hold a null or a component that isn't finite, take no part, neither do rows
without an id; vectors of another length than the query's are no candidates; empty vectors score 0 with each other; equal scores go to
the smaller id; repeated rows count as candidates of their own, but never for a query of their id; fewer candidates than k
give fewer rows; an empty table gives an empty result; extra columns are ignored.
"""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from dpset.llm.common import arrow, small_batches, stored

BLOCK, QUERIES, DEALS, CELLS, FIRST, WILD = 2048, 1024, 64, 256, 20, 2.0**40
#: Components of a block at most, so that long vectors make blocks of fewer rows.
BLOCK_COMPONENTS, QUERY_COMPONENTS = 1 << 17, 1 << 16
_LONG = 2**63 - 1
_CELLS = "block long, dim int, n int, entries binary, soles binary, wild binary, cells binary, low binary, width binary"
_QUERIES = "query_block long, dim int, uids binary, query_ids binary, exact binary"
_FOUND = "uid long, entry long, lower double, upper double"


def whole_components(x: np.ndarray) -> list[int] | np.ndarray:
    """floor(256 * x) of each component as whole numbers: an int64 array, or Python integers where one doesn't fit."""
    x = np.asarray(x, dtype=np.float64)
    if not len(x) or np.abs(x).max() < 2.0**53:
        return np.floor(256.0 * x).astype(np.int64)
    return [int(v) * 256 if abs(v) >= 2.0**53 else math.floor(256.0 * v) for v in x.tolist()]


def inner_product(a, b) -> int:
    """Exact, whatever the size."""
    if isinstance(a, np.ndarray) and isinstance(b, np.ndarray):
        if not len(a):
            return 0
        if float(np.abs(a).max()) * float(np.abs(b).max()) * len(a) < 2.0**62:
            return int(a @ b)
    return sum(int(x) * int(y) for x, y in zip(a, b, strict=True))


def usable(vectors: DataFrame) -> DataFrame:
    """vec_id, x (array of doubles) of the rows that take part."""
    x = F.transform("embedding", lambda v: v.cast("double"))
    fine = F.forall("x", lambda v: v.isNotNull() & ~F.isnan(v) & (F.abs(v) < F.lit(float("inf"))))
    return vectors.where("vec_id IS NOT NULL AND embedding IS NOT NULL").select(F.col("vec_id").cast("long").alias("vec_id"), x.alias("x")).where(F.coalesce(fine, F.lit(False)))


def distinct_vectors(rows: DataFrame, k: int) -> DataFrame:
    """entry, x, ids: each distinct vector with its k + 1 smallest ids, an id as often as it occurs (k times at most)."""
    rank = F.row_number().over(Window.partitionBy("x").orderBy("vec_id"))
    least = rows.groupBy("x", "vec_id").agg(F.least(F.count(F.lit(1)), F.lit(k)).cast("int").alias("n")).withColumn("rank", rank).where(F.col("rank") <= k + 1)
    ids = F.flatten(F.transform(F.array_sort(F.collect_list(F.struct("vec_id", "n"))), lambda s: F.array_repeat(s["vec_id"], s["n"])))
    return least.groupBy("x").agg(ids.alias("ids")).select(F.monotonically_increasing_id().alias("entry"), "x", "ids")


def _by_length(batches: Iterator[pa.RecordBatch], size: int, components: int) -> Iterator[tuple[int, int, list[tuple], np.ndarray]]:
    """Blocks of at most ``size`` rows of one vector length: a number unique in the job, the length, the other columns, the vectors."""
    from pyspark import TaskContext

    number, held = TaskContext.get().partitionId() << 32, {}
    for batch in batches:
        others = [batch[c].to_pylist() for c in batch.schema.names if c != "x"]
        for x, *other in zip(batch["x"].to_pylist(), *others, strict=True):
            held.setdefault(len(x), []).append((x, *other))
            if len(held[len(x)]) == max(1, min(size, components // max(1, len(x)))):
                own = held.pop(len(x))
                yield number, len(x), [r[1:] for r in own], np.array([r[0] for r in own], dtype=np.float64).reshape(len(own), len(x))
                number += 1
    for dim, own in held.items():
        yield number, dim, [r[1:] for r in own], np.array([r[0] for r in own], dtype=np.float64).reshape(len(own), dim)
        number += 1


def approximation(exact: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Cell numbers of whole-number vectors, and each dimension's lowest edge and cell width."""
    if not exact.size:
        return np.zeros(exact.shape, np.uint8), np.zeros(exact.shape[1]), np.ones(exact.shape[1])
    low = exact.min(axis=0)
    width = (exact.max(axis=0) - low + 1) / CELLS
    return np.clip(((exact - low) / width).astype(np.int64), 0, CELLS - 1).astype(np.uint8), low, width


def bounds(queries: np.ndarray, cells: np.ndarray, low: np.ndarray, width: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Lower and upper bound of the inner product of each query with each cell vector.

    The slack holds half a cell (and a little more, for a value that rounding puts beside its cell) and the rounding of the product.
    """
    middle = (queries * width) @ cells.T.astype(np.float64) + (queries @ (low + width / 2))[:, None]
    size = np.abs(queries) @ (np.abs(low) + width * CELLS)
    slack = (np.abs(queries) @ width * 0.501 + size * 1e-15 * (queries.shape[1] + 8) + 1e-6)[:, None]
    return middle - slack, middle + slack


def _pack_cells(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for number, dim, others, x in _by_length(batches, BLOCK, BLOCK_COMPONENTS):
        wild = (np.abs(x) > WILD).any(axis=1) if dim else np.zeros(len(x), bool)
        cells, low, width = approximation(np.floor(256 * np.where(wild[:, None], 0, x)))
        sole = [ids[0] if len(set(ids)) == 1 else None for _, ids in others]
        # An entry of one id is none for the query of that id; -1 with the flag off stands for "several ids".
        soles = np.array([(0, 0) if s is None else (1, s) for s in sole], dtype=np.int64)
        one = lambda a: ([a.tobytes()], pa.binary())
        yield arrow({"block": ([number], pa.int64()), "dim": ([dim], pa.int32()), "n": ([len(x)], pa.int32()), "entries": one(np.array([e for e, _ in others], np.int64)), "soles": one(soles), "wild": one(wild), "cells": one(cells), "low": one(low), "width": one(width)})


def _pack_queries(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for number, dim, others, x in _by_length(batches, QUERIES, QUERY_COMPONENTS):
        one = lambda a: ([a.tobytes()], pa.binary())
        yield arrow({"query_block": ([number], pa.int64()), "dim": ([dim], pa.int32()), "uids": one(np.array([u for u, _ in others], np.int64)), "query_ids": one(np.array([q for _, q in others], np.int64)), "exact": one(x)})


class Scan:
    """The candidates of one block of queries over the blocks of cells seen so far."""

    def __init__(self, uids: np.ndarray, query_ids: np.ndarray, x: np.ndarray, k: int) -> None:
        self.uids, self.query_ids, self.k = uids, query_ids, k
        self.wild = (np.abs(x) > WILD).any(axis=1) if x.shape[1] else np.zeros(len(x), bool)
        self.queries = np.floor(256 * np.where(self.wild[:, None], 0, x))
        self.best = np.full((len(uids), k), -np.inf)
        self.found: list[list[tuple[np.ndarray, np.ndarray, np.ndarray]]] = [[] for _ in uids]

    def add(self, entries: np.ndarray, soles: np.ndarray, wild: np.ndarray, cells: np.ndarray, low: np.ndarray, width: np.ndarray) -> None:
        lower, upper = bounds(self.queries, cells, low, width)
        loose = self.wild[:, None] | wild[None, :]
        lower[loose], upper[loose] = -np.inf, np.inf
        own = (soles[:, 0] > 0)[None, :] & (soles[:, 1][None, :] == self.query_ids[:, None])
        lower[own], upper[own] = -np.inf, -np.inf
        both = np.concatenate([self.best, lower], axis=1)
        self.best = np.partition(both, both.shape[1] - self.k, axis=1)[:, -self.k :]
        certain = self.best.min(axis=1)
        query, entry = np.nonzero((upper >= certain[:, None]) & ~own)
        edges = np.searchsorted(query, np.arange(len(self.uids) + 1))
        for i in range(len(self.uids)):
            pick = entry[edges[i] : edges[i + 1]]
            if len(pick):
                self.found[i].append((entries[pick], lower[i, pick], upper[i, pick]))

    def result(self) -> pa.RecordBatch:
        certain = self.best.min(axis=1)
        parts = [(np.full(len(e), i), e, low, up) for i, own in enumerate(self.found) for e, low, up in own]
        if not parts:
            parts = [(np.zeros(0, np.int64), np.zeros(0, np.int64), np.zeros(0), np.zeros(0))]
        query, entry, lower, upper = (np.concatenate(c) for c in zip(*parts, strict=True))
        keep = upper >= certain[query]
        return arrow({"uid": (self.uids[query[keep]], pa.int64()), "entry": (entry[keep], pa.int64()), "lower": (lower[keep], pa.float64()), "upper": (upper[keep], pa.float64())})


def _scan(batches: Iterator[pa.RecordBatch], k: int) -> Iterator[pa.RecordBatch]:
    """Rows come sorted by block of queries and deal, the queries before the cells."""
    scan = None
    for batch in batches:
        for i in range(batch.num_rows):
            dim, n = batch["dim"][i].as_py(), batch["n"][i].as_py()
            take = lambda name, kind, i=i, batch=batch: np.frombuffer(batch[name][i].as_buffer(), kind)
            if n is None:
                if scan is not None:
                    yield scan.result()
                ids = take("query_ids", np.int64)
                scan = Scan(take("uids", np.int64), ids, take("exact", np.float64).reshape(len(ids), dim), k)
            elif scan is not None:
                scan.add(take("entries", np.int64), take("soles", np.int64).reshape(-1, 2), take("wild", bool), take("cells", np.uint8).reshape(n, dim), take("low", np.float64), take("width", np.float64))
    if scan is not None:
        yield scan.result()


def _score(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Exact scores. ``order`` holds what a double can't: the score as text of its true value."""
    for batch in batches:
        memo: dict[int, object] = {}
        scores = []
        for uid, q, x in zip(batch["uid"].to_pylist(), batch["q"].to_pylist(), batch["x"].to_pylist(), strict=True):
            if uid not in memo:
                memo = {uid: whole_components(q)}
            scores.append(inner_product(memo[uid], whole_components(x)))
        near = [max(-_LONG - 1, min(_LONG, s)) for s in scores]
        beyond = [None if s == n else ("+" if s > 0 else "-") + f"{abs(s):0700d}" for s, n in zip(scores, near, strict=True)]
        yield arrow({"uid": batch["uid"], "query_id": batch["query_id"], "ids": batch["ids"], "score": (near, pa.int64()), "beyond": (beyond, pa.string())})


def _best_first() -> list[Column]:
    """Order of exact scores, best first. Scores beyond a long share its end and are told apart by their digits."""
    up, down = F.when(F.col("beyond").startswith("+"), F.col("beyond")), F.when(F.col("beyond").startswith("-"), F.col("beyond"))
    return [F.desc("score"), up.desc_nulls_last(), down.asc_nulls_first(), F.asc("vec_id")]


def top_k(spark: SparkSession, vectors: DataFrame, is_query, k: int = 5, first: int = FIRST) -> DataFrame:
    """query_id, rank, vec_id, score: the k rows of largest integer inner product for each query row (never itself).

    ``is_query`` is a condition on vec_id.
    """
    small_batches(spark)
    rows = usable(vectors.select("vec_id", "embedding"))
    entries = stored(distinct_vectors(rows, k), spark)
    asked = stored(rows.where(is_query).select(F.monotonically_increasing_id().alias("uid"), F.col("vec_id").alias("query_id"), "x"), spark)
    cells = stored(entries.select("x", "entry", "ids").mapInArrow(_pack_cells, _CELLS), spark)
    blocks = stored(asked.select("x", "uid", "query_id").mapInArrow(_pack_queries, _QUERIES), spark)
    deal = F.pmod(F.xxhash64("block"), F.lit(DEALS)).cast("int")
    # Rows of blocks, not of vectors: a block of queries goes once to each deal, a block of cells once to each block of queries.
    deals = cells.select("dim", deal.alias("deal")).distinct()
    left = blocks.join(deals, "dim").select("query_block", "deal", "dim", "uids", "query_ids", "exact")
    right = cells.withColumn("deal", deal).join(blocks.select("dim", "query_block"), "dim").drop("block")
    met = left.unionByName(right, allowMissingColumns=True).repartition("query_block", "deal").sortWithinPartitions("query_block", "deal", F.col("cells").isNotNull())
    found = stored(met.select("dim", "n", "uids", "query_ids", "exact", "entries", "soles", "wild", "cells", "low", "width").mapInArrow(lambda b: _scan(b, k), _FOUND), spark)
    at = F.row_number().over(Window.partitionBy("uid").orderBy(F.desc("lower"), "entry"))
    certain = found.withColumn("at", at).where(F.col("at") <= k).groupBy("uid").agg(F.count(F.lit(1)).alias("n"), F.min("lower").alias("least"))
    candidates = found.join(certain, "uid").where((F.col("n") < k) | (F.col("upper") >= F.col("least"))).select("uid", "entry", "upper")

    def scored(pairs: DataFrame) -> DataFrame:
        met = pairs.select("uid", "entry").join(entries, "entry").join(asked.select("uid", "query_id", F.col("x").alias("q")), "uid")
        out = met.select("uid", "query_id", "q", "x", "ids").sortWithinPartitions("uid").mapInArrow(_score, "uid long, query_id long, ids array<long>, score long, beyond string")
        return out.select("uid", "query_id", F.explode(F.filter("ids", lambda i: i != F.col("query_id"))).alias("vec_id"), "score", "beyond")

    order = F.row_number().over(Window.partitionBy("uid").orderBy(F.desc("upper"), "entry"))
    candidates = stored(candidates.withColumn("turn", order), spark)
    early = stored(scored(candidates.where(F.col("turn") <= first)), spark)
    nth = F.row_number().over(Window.partitionBy("uid").orderBy(*_best_first()))
    reached = early.withColumn("nth", nth).where(F.col("nth") == k).select("uid", F.when(~F.coalesce(F.col("beyond").startswith("-"), F.lit(False)), F.col("score").cast("double")).alias("reached"))
    # Where the bound is under a score that k rows reach, the order of reading ends: the result is certain.
    rest = candidates.where(F.col("turn") > first).join(reached, "uid", "left").where(F.col("reached").isNull() | (F.col("upper") >= F.col("reached")))
    everything = early.unionByName(scored(rest))
    rank = F.row_number().over(Window.partitionBy("query_id").orderBy(*_best_first()))
    return everything.select("query_id", rank.cast("int").alias("rank"), "vec_id", "score").where(F.col("rank") <= k)


SQL = """
WITH v AS (SELECT vec_id, list_transform(embedding, lambda x: floor(256 * x::DOUBLE)) AS e FROM embeddings
    WHERE vec_id IS NOT NULL AND embedding IS NOT NULL AND len(list_filter(embedding, lambda x: x IS NULL OR NOT isfinite(x))) = 0),
s AS (SELECT q.vec_id AS query_id, c.vec_id, list_dot_product(q.e, c.e)::BIGINT AS score FROM v q JOIN v c ON c.vec_id <> q.vec_id AND len(c.e) = len(q.e) WHERE q.vec_id % 50 = 0)
SELECT query_id, row_number() OVER (PARTITION BY query_id ORDER BY score DESC, vec_id)::INTEGER AS rank, vec_id, score FROM s
QUALIFY row_number() OVER (PARTITION BY query_id ORDER BY score DESC, vec_id) <= 5
"""
