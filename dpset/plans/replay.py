"""Many series over the same batches at once: steps are places of an array, depth is the only loop.

Where all batches are at hand (experiments, backfills), a series need not go step by step. A node's counts in all steps are one array; which of its
steps it is tested in follows from its parent's array of classes; so each level of the tree is one join with the level above,
for any number of runs (budgets, methods, bounds) together. Levels end where noise admits nothing more. A node that holds less than a core's share of the sets
leaves the levels: its whole subtree is walked in one task (``subtrees``), so levels are few and only hold large nodes.

The strict incremental series (sets that wait are carried), and independent releases of every step. The results equal
Series.apply and static_release draw for draw.
"""

from __future__ import annotations

import hashlib
import math
from collections.abc import Callable, Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Observation, SparkSession
from pyspark.sql import functions as F

from dpset.config import ReleaseConfig
from dpset.functions import cuts
from dpset.functions.budget import refuse_supercritical
from dpset.functions.noise import laplace, leading_bits, uniform
from dpset.functions.taxonomy import LEVEL, Taxonomy
from dpset.operators.storage import kept, removed, stored
from dpset.plans import subtrees

METHODS = ("incremental", "refresh", "separate")


@dataclass(frozen=True)
class Run:
    """One series: a name, a method, and the budget of each step."""

    name: str
    method: str
    budgets: tuple[float, ...]


def _by_set(batches: DataFrame, last: int) -> DataFrame:
    """items, by_step (step, cnt): one row an itemset."""
    return batches.where(F.col("step") <= last).groupBy("items").agg(F.collect_list(F.struct("step", "cnt")).alias("by_step"))  # at most one entry a step and batch row


def level_counts_by_cut(alive: DataFrame, depth: int, tax: Taxonomy, cfg: ReleaseConfig, last: int, reread: bool = False) -> DataFrame:
    """cut, parent_key, items (a set that passes), n: counts of steps 0 to last of the nodes at one depth that the given sets reach.

    ``reread``: the way of full refreshes. Every step takes all sets up to it again, so n holds cumulative counts and
    the work is that of as many releases of growing size.
    """
    if reread:
        upto = F.aggregate(F.filter("by_step", lambda b: b["step"] <= F.col("now")), F.lit(0).cast("long"), lambda acc, b: acc + b["cnt"])
        rows = alive.withColumn("now", F.explode(F.sequence(F.lit(0), F.lit(last)))).select("items", F.col("now").alias("step"), upto.alias("cnt")).where("cnt > 0")
    else:
        rows = alive.select("items", F.explode("by_step").alias("b")).select("items", "b.step", "b.cnt") if "cut" not in alive.columns else alive.select("items", "cut", F.explode("by_step").alias("b")).select("items", "cut", "b.step", "b.cnt")
    if "cut" not in rows.columns:
        rows = rows.withColumn("cut", cuts.cut_on(F.col("items"), depth, tax, cfg.order, cfg.secret)).where("cut IS NOT NULL")
    parts = int(alive.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    counted = rows.groupBy("cut", "step").agg(F.sum("cnt").alias("cnt"), F.first("items").alias("items"))
    # A node's steps and draws are work that its bytes don't show: partitions stay as many as asked for.
    counted = counted.repartition(parts, "cut").groupBy("cut").agg(F.map_from_entries(F.collect_list(F.struct("step", "cnt"))).alias("m"), F.first("items").alias("items"))
    n = F.transform(F.sequence(F.lit(0), F.lit(last)), lambda i: F.coalesce(F.element_at("m", i), F.lit(0)).cast("long"))
    parent = cuts.node_id(cuts.cut_on(F.col("items"), depth - 1, tax, cfg.order, cfg.secret)) if depth else cuts.root_id(tax)
    return counted.select("cut", parent.alias("parent_key"), "items", n.alias("n"))


def _draws(cfg: ReleaseConfig, last: int) -> Column:
    """Noise of scale 1 of a node at every step."""
    # The key and each uniform number are bound, or the optimizer puts the expressions that make them into every use.
    one = lambda k: F.transform(F.sequence(F.lit(0), F.lit(last)), lambda i: cuts.bound(uniform(cfg.secret, i, k), lambda u: laplace(u, 1.0)))
    return cuts.bound(F.col("node_key"), one)


def _absent(front: DataFrame, real: DataFrame, tax: Taxonomy, cfg: ReleaseConfig, last: int) -> DataFrame:
    """Children of the nodes of the front that hold no record in any step, but whose draw passes the threshold in a step in which the parent is open: draws and thresholds share their scale, so budgets don't matter.

    Draws are compared first: few pass, and only those are looked up among the nodes that hold records.
    """
    # A small row makes 2^fan_out children with a draw a step: partitions go by work, not by the bytes that adaptive execution sees.
    nodes = front.repartition(int(front.sparkSession.conf.get("spark.sql.shuffle.partitions")), "node_key").where("n_internal > 0")
    nodes = nodes.withColumn("split", cuts.next_split(F.col("cut"), tax, cfg.order, cfg.secret))
    nodes = nodes.select(F.col("node_key").alias("parent_key"), F.filter("cut", lambda c: c != F.col("split")).alias("others"), cuts.children(F.col("split"), tax).alias("children"), F.col("n_internal").alias("parent_n"), F.col("rest").alias("parent_rest"), "above", "steps")
    each = nodes.mapInArrow(lambda b: _drawn(b, cfg), "node_key string, parent_key string, cut array<bigint>, parent_n bigint, parent_rest double, above binary")
    each = each.join(real.select("node_key"), "node_key", "left_anti")
    zeros = F.array_repeat(F.lit(0).cast("long"), F.lit(last + 1))
    return each.select("node_key", "parent_key", "cut", zeros.alias("n"), "parent_n", "parent_rest", "above")


#: Children that are drawn for together.
_TOGETHER = 1 << 15


def _drawn(batches: Iterator[pa.RecordBatch], cfg: ReleaseConfig) -> Iterator[pa.RecordBatch]:
    """The children (all subsets of a node's children in its place) with a draw that may pass in an open step of the parent. Draws are told by their first 32 bits, so a few more come out than pass."""
    inner, leaf = (min(max(0, math.floor((1 - math.exp(-x) / 2) * (1 << 32)) - 1), (1 << 32) - 1) for x in _least(cfg))
    for whole in batches:
        rows, at = whole.select(["others", "children", "steps"]).to_pylist(), 0
        while at < len(rows):
            made, of, least, end = [], [], [], at
            while end < len(rows) and len(made) < _TOGETHER:
                r = rows[end]
                subsets = [[]]
                for x in r["children"]:  # in the order of their masks, the empty one first
                    subsets += [[*s, x] for s in subsets]
                made += [sorted(r["others"] + s) for s in subsets[1:]]
                of += [end] * (len(subsets) - 1)
                least += [leaf if max(made[-1]) < LEVEL else inner] * (len(subsets) - 1)
                end += 1
            keys = [hashlib.md5(",".join(map(str, c)).encode()).hexdigest() for c in made]
            text = np.frombuffer("".join(keys).encode(), np.uint8).reshape(len(keys), 32)
            of, least, passes = np.array(of), np.array(least, np.uint32), np.zeros(len(keys), bool)
            by_step: dict[int, list[int]] = {}
            for k in range(at, end):
                for i in rows[k]["steps"]:
                    by_step.setdefault(i, []).append(k)
            for i, nodes in by_step.items():
                open_ = np.zeros(end - at, bool)
                open_[np.array(nodes) - at] = True
                some = np.flatnonzero(open_[of - at])
                passes[some] |= leading_bits(f"{cfg.secret}|{i}|".encode(), text[some]) >= least[some]
            found = np.flatnonzero(passes)
            parents = pa.array(of[found])
            col = lambda k: whole.column(whole.schema.get_field_index(k)).take(parents)  # noqa: E731, B023
            yield pa.record_batch([pa.array([keys[x] for x in found], pa.string()), col("parent_key"), pa.array([made[x] for x in found], pa.list_(pa.int64())), col("parent_n"), col("parent_rest"), col("above")], names=["node_key", "parent_key", "cut", "parent_n", "parent_rest", "above"])
            at = end


def _least(cfg: ReleaseConfig) -> tuple[float, float]:
    """Thresholds of inner nodes and of leaves, for noise of scale 1."""
    return math.sqrt(2.0) * cfg.c1 * cfg.sensitivity, math.sqrt(2.0) * cfg.c2 * cfg.sensitivity


#: One row a node that is not a leaf (above: for each run and step, a bit: is it established or its count released), and one row a leaf and run (value).
_FOUND = "node_key string, cut array<bigint>, n_internal bigint, rest double, above binary, steps array<int>, run int, value array<double>"
#: Nodes whose runs and steps are walked together in memory.
_CHUNK = 4096
#: Sets (one for each step) of a subtree that a task may hold.
_MOST_HELD = 200_000
#: Children of a node that subtrees name by bits: their subsets are listed in memory.
_MOST_CHILDREN = 12


def _chunk(budgets: np.ndarray) -> int:
    return max(1, _CHUNK * 51 // budgets.size)


def judge(n: np.ndarray, z: np.ndarray, eps: np.ndarray, c: np.ndarray, above: np.ndarray, budgets: np.ndarray, methods: list[str], cfg: ReleaseConfig, reread: bool) -> tuple[np.ndarray, np.ndarray]:
    """on, value (not a number: none), both node x run x step: what is established or released, from counts and draws (node x step) and the parents' classes."""
    upto = np.cumsum(n, axis=1)
    alpha = eps[:, None, None] * budgets[None]
    over = 1 / alpha
    own = np.empty(alpha.shape)
    for r, m in enumerate(methods):
        own[:, r] = upto if m == "refresh" and not reread else n
    noise = z[:, None, :] * (cfg.sensitivity / alpha)
    theta = c[:, None, None] * over if cfg.scheme == "mean" else c[:, None, None] / alpha
    value = own + noise
    on = above & (value >= theta)
    value[~on] = np.nan
    kept = [r for r, m in enumerate(methods) if m == "incremental"]
    if kept:
        shape = (len(n), len(kept))
        known, psum, sia, visits, waiting = np.zeros(shape, bool), np.zeros(shape), np.zeros(shape), np.zeros(shape, np.int64), np.zeros(shape, np.int64)
        for i in range(n.shape[1]):
            new = n[:, i, None]
            nc = new + np.where(known, 0, waiting) + noise[:, kept, i]
            psum, sia, visits = np.where(known, psum, 0.0) + nc, np.where(known, sia, 0.0) + over[:, kept, i], np.where(known, visits, 0) + 1
            passes = psum >= (c[:, None] * sia / visits if cfg.scheme == "mean" else c[:, None] / alpha[:, kept, i])
            # What is known stays; what isn't is tested on its own noisy count.
            known = above[:, kept, i] & (known | passes)
            waiting = np.where(known, 0, waiting + new)
            on[:, kept, i], value[:, kept, i] = known, np.where(known & passes, psum, np.nan)
    return on, value


def _walk(batches: Iterator[pa.RecordBatch], budgets: np.ndarray, methods: list[str], cfg: ReleaseConfig, reread: bool, only_last: bool) -> Iterator[pa.RecordBatch]:
    runs, steps = budgets.shape
    c1, c2 = _least(cfg)
    chunk = _chunk(budgets)
    fields = [pa.field("node_key", pa.string()), pa.field("cut", pa.list_(pa.int64())), pa.field("n_internal", pa.int64()), pa.field("rest", pa.float64()), pa.field("above", pa.binary()), pa.field("steps", pa.list_(pa.int32())), pa.field("run", pa.int32()), pa.field("value", pa.list_(pa.float64()))]
    schema = pa.schema(fields)
    last_only = [only_last and m != "separate" for m in methods]
    for whole in batches:
        for at in range(0, whole.num_rows, chunk):
            b = whole.slice(at, chunk)
            col = lambda k: b.column(b.schema.get_field_index(k))  # noqa: E731, B023
            grid = lambda k: col(k).flatten().to_numpy(zero_copy_only=False).reshape(b.num_rows, steps)  # noqa: E731, B023
            leaf = col("leaf").to_numpy(zero_copy_only=False).astype(bool)
            above = np.stack([np.unpackbits(np.frombuffer(x, np.uint8), count=runs * steps) for x in col("above").to_pylist()]).reshape(b.num_rows, runs, steps).astype(bool)
            on, value = judge(grid("n"), grid("z"), col("eps").to_numpy(zero_copy_only=False), np.where(leaf, c2, c1), above, budgets, methods, cfg, reread)
            inner = np.flatnonzero(~leaf & on.any(axis=(1, 2)))
            bits = np.packbits(on[inner].reshape(len(inner), runs * steps), axis=1)
            some = on[inner].any(axis=1)
            shown = ~np.isnan(value)
            for r in np.flatnonzero(last_only):
                shown[:, r, :-1] = False
            node, run = np.nonzero(leaf[:, None] & shown.any(axis=2))
            cut = col("cut").take(pa.array(np.concatenate([inner, node])))
            key = col("node_key").take(pa.array(np.concatenate([inner, node])))
            none, k = [None] * len(node), len(inner)
            values = [value[x, r, -1:] if last_only[r] else value[x, r] for x, r in zip(node, run, strict=True)]
            yield pa.record_batch(
                [
                    key, cut, pa.array([*col("n_internal").take(pa.array(inner)).to_pylist(), *none], pa.int64()), pa.array([*col("rest").take(pa.array(inner)).to_pylist(), *none], pa.float64()),
                    pa.array([*(x.tobytes() for x in bits), *none], pa.binary()), pa.array([*(np.flatnonzero(x) for x in some), *none], pa.list_(pa.int32())),
                    pa.array([*[None] * k, *run.tolist()], pa.int32()), _lists([None] * k, values),
                ],
                schema=schema,
            )


def _lists(before: list[None], values: list[np.ndarray]) -> pa.Array:
    """Lists of numbers after some nulls; what is not a number is null."""
    flat = np.concatenate(values) if values else np.empty(0)
    ends = np.cumsum([0, *([0] * len(before)), *(len(v) for v in values)])
    mask = np.array([True] * len(before) + [False] * len(values) , bool)
    return pa.ListArray.from_arrays(pa.array(ends, pa.int32()), pa.array(flat, pa.float64(), mask=np.isnan(flat)), mask=pa.array(mask, pa.bool_()))


def _root(spark: SparkSession, tax: Taxonomy, budgets: np.ndarray) -> DataFrame:
    everywhere = np.packbits(np.ones(budgets.size, bool)).tobytes()
    return spark.range(1).select(cuts.root_id(tax).alias("node_key"), F.array(F.lit(tax.root).cast("long")).alias("cut"), F.lit(tax.total_internal).cast("long").alias("n_internal"), F.lit(0.5).alias("rest"), F.lit(everywhere).alias("above"))


def level_counts(alive: DataFrame, make: Callable[[], subtrees.Walk]) -> DataFrame:
    """Partial counts of the children of the nodes that sets have reached."""
    return alive.mapInArrow(lambda b: subtrees.counted(b, make), subtrees.COUNTS)


def _behind(front: DataFrame, rows: DataFrame, nodes: int) -> DataFrame:
    """Nodes (so many at most) and rows with their node_key: partitions hold whole nodes, of each first itself. What a node makes of its rows isn't seen in bytes: several partitions a core even it out."""
    spark = front.sparkSession
    parts = min(nodes, max(int(spark.conf.get("spark.sql.shuffle.partitions")), 6 * spark.sparkContext.defaultParallelism))
    return front.unionByName(rows, allowMissingColumns=True).repartition(parts, "node_key").sortWithinPartitions("node_key", F.col("cut").isNull())


def _by_subtrees(spark: SparkSession, batches: DataFrame, tax: Taxonomy, cfg: ReleaseConfig, budgets: np.ndarray, methods: list[str], reread: bool, only_last: bool) -> list[DataFrame]:
    """run, cut, value of the leaves: large nodes level by level, subtrees of small ones in one task each."""
    chunk, least = _chunk(budgets), _least(cfg)
    make = lambda: subtrees.Walk(tax, cfg, budgets, methods, reread, only_last, judge, chunk, least)
    front = _root(spark, tax, budgets)
    # Batches are taken as they are: sets of several steps need not meet, sums do.
    alive, place = batches.where((F.col("step") < budgets.shape[1]) & (F.size("items") > 0)).select("items", "step", "cnt"), None
    all_sets = Observation()
    leaves, whole, places, nodes, share = [], [], [], 1, None
    while True:
        rows = _behind(front.select("node_key", "cut", "n_internal", "rest", "above"), level_counts(alive if share is not None else alive.observe(all_sets, F.count(F.lit(1)).alias("n")), make), nodes)
        # What decides the next level is seen while this one is written, without a job of its own.
        seen, with_sets = Observation(), F.when(F.col("held") > 0, F.col("held"))
        inner = F.col("run").isNull()
        found = rows.mapInArrow(lambda b: subtrees.judged(b, make), subtrees.FOUND).observe(
            seen, F.count(F.when(inner, 1)).alias("nodes"), F.count(F.when(~inner, 1)).alias("leaves"), F.min("held").alias("least"), F.max("held").alias("most"), F.min(with_sets).alias("least_with_sets")
        )
        found, sizes = stored(found), seen.get
        if sizes["leaves"]:
            leaves.append(found.where("run IS NOT NULL").select("run", "cut", "value"))
        nodes = sizes["nodes"]
        if not nodes:
            break
        if share is None:
            # A subtree of more sets than this would keep one core at work while others wait, or be much to hold.
            share = min(all_sets.get["n"] / spark.sparkContext.defaultParallelism, _MOST_HELD)
        front = found.where("run IS NULL").drop("run", "value")
        large, small = F.col("held") > share, F.col("held") <= share
        any_large, small_sets = sizes["most"] > share, (sizes["least_with_sets"] or math.inf) <= share
        # Only sets below open nodes go on.
        below = lambda which, *more: alive.mapInArrow(lambda b: subtrees.packed(b, tax), subtrees.PACKED).join(front.where(which & (F.col("held") > 0)).select("parent_key", "mask", "node_key", "cut"), ["parent_key", "mask"]).select("node_key", *more, *subtrees.SETS)  # noqa: E731, B023
        if sizes["least"] <= share:
            some, sets = front.where(small).select("node_key", "cut", "n_internal", "rest", "above"), below(small)
            if small_sets and any_large:
                # Kept once, where they leave the levels; the table that they came from is deleted.
                sets, at = kept(sets)
                places.append(at)
            whole.append((some, sets if small_sets else None, nodes))
        if not any_large:
            break
        (alive, place), before = kept(below(large, "cut").mapInArrow(subtrees.unpacked, subtrees.UNPACKED)), place
        front = front.where(large)
        places.append(place)
        if before:
            removed(spark, before)
    if whole:
        some = _union([n for n, _, _ in whole])
        sets = [s for _, s, _ in whole if s is not None]
        rows = _behind(some, _union(sets) if sets else some.select("node_key", *(F.lit(None).cast("binary").alias(k) for k in subtrees.SETS)).limit(0), sum(n for _, _, n in whole))
        leaves.append(stored(rows.mapInArrow(lambda b: subtrees.walked(b, make), subtrees.LEAVES)))
    for p in places:
        removed(spark, p)
    return leaves


def _union(parts: list[DataFrame]) -> DataFrame:
    rows = parts[0]
    for more in parts[1:]:
        rows = rows.unionByName(more)
    return rows


def _by_levels(spark: SparkSession, batches: DataFrame, tax: Taxonomy, cfg: ReleaseConfig, budgets: np.ndarray, methods: list[str], reread: bool, only_last: bool) -> list[DataFrame]:
    """run, cut, value of the leaves, level by level."""
    last = budgets.shape[1] - 1
    alive = _by_set(batches, last)
    if not reread:
        alive = alive.withColumn("cut", cuts.cut_on(F.col("items"), 0, tax, cfg.order, cfg.secret))
    alive, place = kept(alive)
    root = _root(spark, tax, budgets).withColumn("steps", F.sequence(F.lit(0), F.lit(last)))
    front, leaves, depth = root, [], 0
    while True:
        real = level_counts_by_cut(alive, depth, tax, cfg, last, reread).withColumn("node_key", cuts.node_id(F.col("cut")))
        of = front.select(F.col("node_key").alias("parent_key"), F.col("n_internal").alias("parent_n"), F.col("rest").alias("parent_rest"), "above")
        each = real.join(of, "parent_key").select("node_key", "parent_key", "cut", "n", "parent_n", "parent_rest", "above")
        if cfg.phantoms != "none":
            each = each.unionByName(_absent(front, real, tax, cfg, last))
        each = each.withColumn("n_internal", cuts.internal_total(F.col("cut"), tax)).withColumn("leaf", cuts.is_leaf(F.col("cut")))
        eps = F.when(F.col("leaf"), 0.5 + F.col("parent_rest")).otherwise(F.col("parent_rest") / F.col("parent_n"))
        rest = F.when(F.col("leaf"), 0.0).otherwise(F.col("parent_rest") * (1 - 1 / F.col("parent_n")))
        each = each.select("node_key", "cut", "n_internal", "leaf", eps.alias("eps"), rest.alias("rest"), "n", _draws(cfg, last).alias("z"), "above")
        found = stored(each.mapInArrow(lambda b: _walk(b, budgets, methods, cfg, reread, only_last), _FOUND))
        leaves.append(found.where("run IS NOT NULL").select("run", "cut", "value"))
        front = found.where("run IS NULL").select("node_key", "cut", "n_internal", "rest", "above", "steps")
        if front.isEmpty():
            break
        # Only sets below open nodes go on; the table that they came from is deleted.
        at = F.col("cut") if not reread else cuts.cut_on(F.col("items"), depth, tax, cfg.order, cfg.secret)
        below = alive.withColumn("cut", at).join(front.select("cut"), "cut", "left_semi").select("items", "by_step")
        depth += 1
        if not reread:
            below = below.withColumn("cut", cuts.cut_on(F.col("items"), depth, tax, cfg.order, cfg.secret))
        before, (alive, place) = place, kept(below)
        removed(spark, before)
    removed(spark, place)
    return leaves


def replay(spark: SparkSession, batches: DataFrame, tax: Taxonomy, cfg: ReleaseConfig, runs: list[Run], reread: bool = False, only_last: bool = False) -> DataFrame:
    """run (the name), step, items, noisy, copies of the releases of all runs after each step (or the last one).

    batches: step, items, cnt. All runs have the same number of steps. ``reread``: full refreshes only, from sets read again at every step.
    """
    if cfg.noise != "laplace" or cfg.mode != "strict" or cfg.reuse_alpha or not cfg.carry_held or cfg.phantoms == "binomial":
        raise ValueError("only strict series with Laplace noise and carried sets are replayed")
    if cfg.phantoms != "none":
        refuse_supercritical(tax, cfg.c1)
    last = len(runs[0].budgets) - 1
    if {len(r.budgets) for r in runs} != {last + 1}:
        raise ValueError("runs of one replay have the same number of steps")
    budgets, methods = np.array([r.budgets for r in runs]), [r.method for r in runs]
    by_bits = cfg.order == "coarse_first" and tax.fan_out <= _MOST_CHILDREN
    leaves = (_by_subtrees if by_bits else _by_levels)(spark, batches, tax, cfg, budgets, methods, reread, only_last)
    rows = _union(leaves) if leaves else spark.range(0).select(*(F.lit(None).cast(t).alias(k) for k, t in (("run", "int"), ("cut", "array<bigint>"), ("value", "array<double>"))))
    # A name a run: settings, not data.
    named = lambda of: F.element_at(F.array(*[F.lit(x) for x in of]), F.col("run") + 1)
    rows = rows.select(named([r.name for r in runs]).alias("run"), named(methods).alias("method"), "cut", "value")
    items = F.transform("cut", lambda x: cuts.ordinal_of(x).cast("int"))
    value = F.transform("value", lambda x: F.when(F.round(x) >= 1, x))
    rows = rows.select("run", "method", items.alias("items"), value.alias("value"))
    # Releases of single batches are summed by whoever reads them.
    alone = F.col("method") != "separate"
    total = lambda v: F.aggregate(v, F.lit(0.0), lambda a, x: a + F.coalesce(x, F.lit(0.0)))
    whole = lambda v: F.aggregate(v, F.lit(0).cast("long"), lambda a, x: a + F.coalesce(F.round(x), F.lit(0.0)).cast("long"))
    if only_last:
        own = F.element_at("value", -1)
        noisy = F.when(alone, own).otherwise(cuts.bound(total(F.col("value")), lambda x: F.when(x > 0, x)))
        x = F.struct(noisy.alias("noisy"), F.when(alone, F.round(own).cast("long")).otherwise(whole(F.col("value"))).alias("copies"))
        rows = rows.select("run", "items", F.lit(last).alias("step"), x.alias("x"))
    else:
        added = F.transform("value", lambda _, i: total(F.slice("value", 1, i + 1)))
        rounded = F.transform("value", lambda _, i: whole(F.slice("value", 1, i + 1)))
        noisy = F.when(alone, F.col("value")).otherwise(F.transform(added, lambda x: F.when(x > 0, x)))
        copies = F.when(alone, F.transform("value", lambda x: F.round(x).cast("long"))).otherwise(rounded)
        rows = rows.select("run", "items", F.posexplode(F.arrays_zip(noisy.alias("noisy"), copies.alias("copies"))).alias("step", "x"))
    return rows.where("x.noisy IS NOT NULL").select("run", "step", "items", F.col("x.noisy").alias("noisy"), F.col("x.copies").alias("copies"))
