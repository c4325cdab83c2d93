"""Static and incremental releases: one step of the partition tree, and the series of steps.

A step works on whole paths. Each distinct set of the batch explodes into the nodes of its path; one aggregation counts all
nodes at once (only ids and counts are shuffled by node, never records, and partial sums make the root's few heavy children
harmless); noise, thresholds and classes are columns; a set stops at its first node that isn't established. Held sets enter
below the node they wait at, so they count exactly where their node has ripened. Cuts are rebuilt for kept nodes only.

State (curator's side) is one table a step: ``nodes`` (one row a known node) and ``held`` (sets that wait). A series keeps its steps under one
folder and commits each when its table is whole, so a new driver goes on where the last one stopped and never releases a step twice.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass, field

from pyspark import StorageLevel
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from dpset.config import ReleaseConfig
from dpset.functions import cuts
from dpset.functions.budget import UpdateBound, UpdateRefused, allocate, classify, refuse_supercritical, theta
from dpset.functions.noise import draw, uniform
from dpset.functions.taxonomy import Taxonomy
from dpset.operators.phantoms import absent_children
from dpset.operators.storage import exists, file_system, removed, shared_dir, stored
from dpset.plans import tries

SHAPE = ("parent_key", "depth", "leaf", "n_internal", "eps", "rest")
NODES = (
    "node_key string, parent_key string, cut array<bigint>, depth int, leaf boolean, n_internal bigint, eps double, rest double, status string, "
    "first_step int, last_step int, visits int, sum_inv_alpha double, psum double, nc double, alpha double, theta double, phantom boolean"
)
HELD = "node_key string, depth int, items array<int>, cnt bigint, since int"


def names(ddl: str) -> list[str]:
    return [part.split()[0] for part in ddl.split(", ")]


def refuse_unbounded(tax: Taxonomy, cfg: ReleaseConfig) -> None:
    """All phantoms are kept, so settings under which they multiply are refused before anything is read."""
    if cfg.phantoms != "none" and cfg.noise != "none":
        refuse_supercritical(tax, cfg.c1)


@dataclass
class State:
    """What is carried from step to step."""

    nodes: DataFrame | None = None
    held: DataFrame | None = None


@dataclass
class Series:
    """A series between steps, and what may leave it: leaf counts (node_counts) and releases.

    ``folder``: where its steps are kept (a new one if not given). A folder that holds committed steps is taken up again; other
    settings than those it was begun with are refused. ``initial`` replaces the sanitizer of step 0: a
    function of (spark, sets, tax, cfg, eps) that returns (items, noisy) under eps-differential privacy.
    """

    spark: SparkSession
    tax: Taxonomy
    cfg: ReleaseConfig
    folder: str | None = None
    initial: Callable | None = None
    bound: UpdateBound = field(init=False)
    state: State = field(init=False, default_factory=State)
    releases: dict[int, DataFrame] = field(default_factory=dict)
    counts: dict[int, DataFrame] = field(default_factory=dict)
    spent: dict[int, float] = field(default_factory=dict)

    def __post_init__(self) -> None:
        refuse_unbounded(self.tax, self.cfg)
        self.bound = UpdateBound(self.cfg.updates)
        self.budgets = allocate(self.cfg.eps, self.cfg.updates, self.cfg.allocation, self.cfg.first_share)
        self.folder = self.folder or shared_dir(self.spark)
        settings = f"{self.tax!r} {self.cfg!r} initial={getattr(self.initial, '__name__', None)}"
        if exists(self.spark, f"{self.folder}/settings"):
            if self.spark.read.text(f"{self.folder}/settings").first()[0] != settings:
                raise ValueError(f"{self.folder} was begun with other settings")
        else:
            self.spark.createDataFrame([(settings,)], "value string").coalesce(1).write.text(f"{self.folder}/settings")
        step = 0
        while step <= self.cfg.updates and exists(self.spark, f"{self.folder}/committed-{step}"):
            self.bound.admit(step)
            self._take(step, read_state(self.spark, self._path(step)))
            step += 1

    def _path(self, step: int) -> str:
        return f"{self.folder}/step-{step}"

    def _take(self, step: int, state: State) -> None:
        """Make a committed step the present one."""
        self.state = state
        self.spent[step] = self.budgets[step]
        nodes = self.state.nodes
        self.counts[step] = nodes.where(F.col("leaf") & (F.col("last_step") == step)).select(F.lit(step).alias("step"), "node_key", "cut", "nc", "alpha")
        self.releases[step] = publish(nodes, step, self.cfg)

    def apply(self, step: int, batch: DataFrame) -> DataFrame:
        """Take in a batch (items, cnt) and return its release. A step that is done already is returned unchanged: fresh noise would be a second release that nobody paid for."""
        if step in self.releases:
            return self.releases[step]
        if step > self.cfg.updates or step != self.bound.next_step:
            self.bound.admit(step)
        path = self._path(step)
        if exists(self.spark, path):  # begun by a driver that was lost; the same noise is drawn again
            removed(self.spark, path)
        if step == 0 and self.initial is not None:
            state = adopt(self.spark, self.initial(self.spark, batch, self.tax, self.cfg, self.budgets[0]), batch, self.budgets[0], self.tax, self.cfg, path)
        else:
            state = run_step(self.spark, self.state, batch, step, self.budgets[step], self.tax, self.cfg, path)
        fs, where = file_system(self.spark, f"{self.folder}/committed-{step}")
        fs.create(where).close()
        self.bound.admit(step)
        self._take(step, state)
        return self.releases[step]

    def delete(self, step: int, batch: DataFrame) -> None:
        raise UpdateRefused("records can't be taken out of releases that have been paid for")

    @property
    def nodes(self) -> DataFrame:
        return self.state.nodes

    @property
    def held(self) -> DataFrame:
        return self.state.held

    def all_releases(self) -> DataFrame:
        return union(self.releases.values())

    def all_counts(self) -> DataFrame:
        return union(self.counts.values())

    def counters(self) -> DataFrame:
        """step, nodes, established, leaves, phantoms (new), held_sets, held_records, mb (written): what each step cost."""
        out = []
        for step in self.releases:
            state = read_state(self.spark, self._path(step))
            own = lambda c: F.count_if(c)
            n = state.nodes.agg(F.count(F.lit(1)).alias("nodes"), own(F.col("status") == "established").alias("established"), own("leaf").alias("leaves"), own(F.col("phantom") & (F.col("first_step") == step)).alias("phantoms"))
            h = state.held.agg(F.count(F.lit(1)).alias("held_sets"), F.coalesce(F.sum("cnt"), F.lit(0)).alias("held_records"))
            fs, where = file_system(self.spark, self._path(step))
            out.append(n.join(F.broadcast(h)).select(F.lit(step).alias("step"), "*", F.lit(fs.getContentSummary(where).getLength() / 1e6).alias("mb")))
        return union(out)


def union(frames) -> DataFrame:
    out = None
    for df in frames:
        out = df if out is None else out.unionByName(df)
    return out


def run(spark: SparkSession, batches: DataFrame, tax: Taxonomy, cfg: ReleaseConfig, steps: int | None = None, **more) -> Series:
    """The whole series over batches (step, items, cnt)."""
    series = Series(spark, tax, cfg, **more)
    for i in range((cfg.updates if steps is None else steps) + 1):
        series.apply(i, batches.where(F.col("step") == i).select("items", "cnt"))
    return series


def static_release(spark: SparkSession, sets: DataFrame, tax: Taxonomy, cfg: ReleaseConfig, eps: float | None = None, step: int = 0) -> DataFrame:
    """One-shot sanitization of (items, cnt) with the given budget (default: all of cfg.eps)."""
    refuse_unbounded(tax, cfg)
    eps = cfg.eps if eps is None else eps
    if cfg.noise == "none" and cfg.order == "coarse_first":
        # No draw needs the nodes' names, and nothing is carried on: only leaves are written.
        return _published(_exact_leaves(spark, sets, eps, tax, cfg).withColumnRenamed("nc", "noisy"), step, cfg)
    state = run_step(spark, State(), sets, step, eps, tax, cfg.but(carry_held=False))
    return publish(state.nodes, step, cfg)


#: Items of the sets of a group that a task may hold, and that are worth a task; items of a partition of groups.
MOST_HELD_ITEMS, LEAST_HELD_ITEMS, ITEMS_A_PART = 1_000_000, 20_000, 250_000


def _ancestors(tax: Taxonomy, level: int) -> Column:
    """Ancestors of the column ``items`` at a level."""
    return F.expr(f"array_distinct(transform(items, x -> int(x div {tax.fan_out**level})))") if level else F.col("items")


def _whole_from(sets: DataFrame, total: int, share: float, tax: Taxonomy) -> tuple[Column, bool]:
    """The highest level at which a set's group (the sets with the same ancestors there) holds no more items than a share, else 0; and whether any may have 0."""
    # A few ancestors have few subsets, so some of them are large: levels of fewer subsets than shares aren't looked at.
    level = next((k for k in range(tax.height - 1, 0, -1) if 2 ** min(tax.level_width(k), 62) > total / share), 0)
    name, out = lambda k: F.xxhash64(_ancestors(tax, k)), None
    for k in range(level, 0, -1):
        held = sets.groupBy(name(k).alias("name")).agg(F.sum(F.size("items")).alias("held"))
        # At most total / share names; groups that share one are dealt with alike.
        large = [r["name"] for r in held.where(F.col("held") > share).select("name").collect()]
        if not large:
            return (F.lit(k) if out is None else out.otherwise(k)), False
        small = ~name(k).isin(large)
        out = F.when(small, k) if out is None else out.when(small, k)
        sets = sets.where(~small)
    return (F.lit(0) if out is None else out.otherwise(0)), True


def _exact_leaves(spark: SparkSession, sets: DataFrame, eps: float, tax: Taxonomy, cfg: ReleaseConfig) -> DataFrame:
    """items, nc, theta of the leaves that are reached and pass in a first step without noise.

    Sets with the same ancestors at a level share all nodes above it. From the first level on at which such a group is small, its nodes are counted and
    judged in one task (``tries``), so that a set is shuffled once and no row of its path is. The nodes above are counted from the groups.
    """
    sets = sets.where("size(items) > 0").select("items", F.col("cnt").cast("long").alias("cnt"))
    total = sets.agg(F.sum(F.size("items"))).first()[0] or 0
    share = min(max(total / spark.sparkContext.defaultParallelism, LEAST_HELD_ITEMS), MOST_HELD_ITEMS)
    level, any_alone = _whole_from(sets, total, share, tax)
    up, first = F.when(F.col("level") == 0, F.col("items")), F.when(F.col("level") == 0, F.col("up"))
    for k in range(1, tax.height):
        up = up.when(F.col("level") == k, _ancestors(tax, k))
        first = first.when(F.col("level") == k, F.expr(f"transform(up, x -> int(x * {tax.fan_out**k}))"))
    placed = sets.withColumn("level", level.cast("int")).withColumn("up", up)
    # The first items below a group's ancestors go the way of its sets. A small row makes a path: partitions go by their number, not by the bytes that adaptive execution sees.
    parts = max(min(int(spark.conf.get("spark.sql.shuffle.partitions")), 10 * total // ITEMS_A_PART + 1), total // ITEMS_A_PART + 1)
    groups = placed.groupBy("level", "up").agg(F.sum("cnt").alias("cnt")).repartition(parts).withColumn("items", first)
    length = sum((F.when(F.col("level") < k, F.size(_ancestors(tax, k))).otherwise(0) for k in range(1, tax.height + 1)), F.lit(0))
    above = groups.select("level", "up", "items", "cnt", F.posexplode(cuts.path(F.col("items"), tax, cfg.order, cfg.secret, length)).alias("at", "p")).select("level", "up", "items", "cnt", "at", "p.*")
    judged = stored(_noisy(_met(count_nodes(above, ending=any_alone), None, cfg), 0, eps, cfg).select("node_key", *["items"] * any_alone, "leaf", "status", "nc", "theta"))
    stops = judged.where("NOT leaf AND status <> 'established'").select(F.col("node_key").alias("id"))
    # Groups of one set end in leaves.
    alone = judged.where("leaf AND nc >= theta") if any_alone else None
    if not stops.isEmpty():
        dead = stored(above.join(stops, "id", "left_semi").select("level", "up").distinct())
        placed = placed.join(dead, ["level", "up"], "left_anti")
        if any_alone:
            alone = alone.join(dead.where("level = 0").select(F.col("up").alias("items")), "items", "left_anti")
    below = placed.where("level > 0").select(F.xxhash64("level", "up").alias("key"), "level", "items", "cnt").repartition(parts, "key").sortWithinPartitions("key")
    leaves = below.mapInArrow(lambda b: tries.walked(b, tax, eps, cfg), tries.LEAVES)
    return stored(leaves if alone is None else leaves.unionByName(alone.select("items", "nc", "theta")))


def items_of(cut: Column) -> Column:
    return F.transform(cut, lambda c: cuts.ordinal_of(c).cast("int"))


def publish(nodes: DataFrame, step: int, cfg: ReleaseConfig) -> DataFrame:
    """step, basis, items, noisy, copies: leaves whose value reaches their threshold; copies is the rounded value."""
    value = F.col("psum") if cfg.basis == "accumulated" else F.when(F.col("last_step") == step, F.col("nc")).otherwise(F.lit(0.0))
    return _published(nodes.where("leaf").withColumn("noisy", value).withColumn("items", items_of(F.col("cut"))), step, cfg)


def _published(leaves: DataFrame, step: int, cfg: ReleaseConfig) -> DataFrame:
    rows = leaves.where((F.col("noisy") >= F.col("theta")) & (F.round("noisy") >= 1))
    return rows.select(F.lit(step).alias("step"), F.lit(cfg.basis).alias("basis"), "items", "noisy", F.round("noisy").cast("long").alias("copies"))


def expand_copies(release: DataFrame) -> DataFrame:
    """One row per copy."""
    return release.select("step", "items", F.explode(F.sequence(F.lit(1).cast("long"), "copies")).alias("copy"))


# -- state tables ----------------------------------------------------------------------------------


def read_state(spark: SparkSession, path: str) -> State:
    parts = spark.read.schema(f"kind string, {NODES}, items array<int>, cnt bigint, since int").parquet(*[f"{path}/{p}" for p in _parts(spark, path)])
    return State(parts.where("kind = 'node'").select(names(NODES)), parts.where("kind = 'held'").select("node_key", "depth", "items", "cnt", "since"))


def _parts(spark: SparkSession, path: str) -> list[str]:
    fs, where = file_system(spark, path)
    return sorted(x.getPath().getName() for x in fs.listStatus(where))


def _rows_of(nodes: DataFrame, held: DataFrame | None) -> DataFrame:
    """Both tables as one, so that a step is one write."""
    out = nodes.select(F.lit("node").alias("kind"), *names(NODES), F.lit(None).cast("array<int>").alias("items"), F.lit(None).cast("bigint").alias("cnt"), F.lit(None).cast("int").alias("since"))
    return out if held is None else out.unionByName(held.withColumn("kind", F.lit("held")), allowMissingColumns=True)


# -- one step --------------------------------------------------------------------------------------


def _noisy(rows: DataFrame, step: int, eps: float, cfg: ReleaseConfig) -> DataFrame:
    """nc, and what a visit adds: rows have node_key, cnt, eps (share), psum, visits, sum_inv_alpha (null: unknown)."""
    alpha = F.col("eps") * F.lit(eps)
    if cfg.reuse_alpha:
        # Established nodes need no test: their part goes to the leaves' counts.
        alpha = F.when(~F.col("leaf") & (F.col("old_status") == "established"), F.lit(None)).when(F.col("leaf") & (F.col("parent_old") == "established"), F.lit(1.0) * eps).otherwise(alpha)
    noise = draw(cfg.noise, uniform(cfg.secret, F.lit(str(step)), F.col("node_key")), F.lit(cfg.sensitivity) / F.col("alpha"))
    rows = rows.withColumn("alpha", alpha)
    rows = rows.withColumn("nc", F.when(F.col("alpha").isNull(), 0.0).otherwise(F.col("cnt") + noise))
    rows = rows.withColumn("visits", F.coalesce("visits", F.lit(0)) + F.col("alpha").isNotNull().cast("int")).withColumn("sum_inv_alpha", F.coalesce("sum_inv_alpha", F.lit(0.0)) + F.coalesce(1 / F.col("alpha"), F.lit(0.0)))
    rows = rows.withColumn("psum", F.coalesce("psum", F.lit(0.0)) + F.col("nc"))
    mean = lambda c: theta(c, F.col("sum_inv_alpha"), F.greatest(F.col("visits"), F.lit(1)), F.col("alpha"), cfg.scheme, cfg.sensitivity)
    rows = rows.withColumn("theta", F.when(F.col("leaf"), mean(cfg.c2)).otherwise(mean(cfg.c1)))
    return rows.withColumn("status", F.when(~F.col("leaf") & (F.col("old_status") == "established"), "established").otherwise(classify(F.col("psum"), F.col("theta"), F.col("leaf"))))


def walk(sets: DataFrame, tax: Taxonomy, cfg: ReleaseConfig) -> DataFrame:
    """sets (node_key, depth, items, cnt, since) with the rows of their paths from ``depth`` on: at, id, parent, n_internal, leaf, eps, rest."""
    out = sets.select("node_key", "depth", "items", "cnt", "since", F.posexplode(cuts.path_of_items(tax, cfg.order, cfg.secret)).alias("at", "p"))
    return out.where("at >= depth").select("node_key", "depth", "items", "cnt", "since", "at", "p.*")


def count_nodes(walked: DataFrame, passing: bool = False, ending: bool = False) -> DataFrame:
    """One row a node of the paths. All but the count follow from the id, and as keys they leave a sum as the only buffer. ``passing``: with the items of a set that passes; ``ending``: with those of leaves."""
    more = [F.first("items").alias("items")] if passing else []
    own = [F.when(F.col("leaf"), F.col("items")).alias("items")] if ending else []
    rows = walked.groupBy("id", "parent", "at", "leaf", "n_internal", "eps", "rest", *own).agg(F.sum("cnt").alias("cnt"), *more)
    return rows.select(F.col("id").alias("node_key"), "cnt", F.col("parent").alias("parent_key"), (F.col("at") + 1).alias("depth"), "leaf", "n_internal", "eps", "rest", *["items"] * (passing or ending))


def _met(cells: DataFrame, nodes: DataFrame | None, cfg: ReleaseConfig) -> DataFrame:
    """Counted nodes beside what is known of them (in mode ``known``: all known nodes)."""
    if nodes is None:
        null = lambda kind: F.lit(None).cast(kind)
        unknown = {"old_status": null("string"), "first_step": null("int"), "visits": null("int"), "sum_inv_alpha": null("double"), "psum": null("double"), "phantom": F.lit(False), "old_cut": null("array<bigint>"), "parent_old": null("string")}
        return cells.withColumns(unknown)
    known = nodes.select("node_key", F.col("status").alias("old_status"), "first_step", "visits", "sum_inv_alpha", "psum", "phantom", F.col("cut").alias("old_cut"), *[F.col(c).alias(f"k_{c}") for c in SHAPE])
    met = cells.join(known, "node_key", "full" if cfg.visit == "known" else "left")
    met = met.select("node_key", F.coalesce("cnt", F.lit(0)).alias("cnt"), *[F.coalesce(c, f"k_{c}").alias(c) for c in SHAPE], "old_status", "first_step", "visits", "sum_inv_alpha", "psum", F.coalesce("phantom", F.lit(False)).alias("phantom"), "old_cut")
    if cfg.reuse_alpha:
        return met.join(nodes.select(F.col("node_key").alias("parent_key"), F.col("status").alias("parent_old")), "parent_key", "left")
    return met.withColumn("parent_old", F.lit(None).cast("string"))


def run_step(spark: SparkSession, state: State, batch: DataFrame, step: int, eps: float, tax: Taxonomy, cfg: ReleaseConfig, path: str | None = None) -> State:
    """The state after a batch, written under ``path``."""
    path = path or shared_dir(spark)
    root, nodes, held = cuts.root_id(tax), state.nodes, state.held if cfg.carry_held else None
    new = batch.select(root.alias("node_key"), F.lit(0).alias("depth"), "items", F.col("cnt").cast("long").alias("cnt"), F.lit(step).alias("since"))
    walked = walk(new if held is None else new.unionByName(held), tax, cfg)
    alone = nodes is None and not cfg.carry_held
    # Used several times in this step; keyed noise makes a recomputed partition equal to the lost one.
    rows = _noisy(_met(count_nodes(walked, alone), nodes, cfg), step, eps, cfg).persist(StorageLevel.MEMORY_AND_DISK)
    # Before it is made it looks as small as the file of the sets, and plans would broadcast it.
    rows.count()
    if alone:
        visited = _reached(batch, walked, rows, tax, cfg)
        _rows_of(_kept(visited, step, tax, cfg), None).write.parquet(f"{path}/part-0")
        if cfg.phantoms != "none" and cfg.noise != "none":
            _write_phantoms(spark, path, rows, nodes, step, eps, tax, cfg)
        rows.unpersist()
        return read_state(spark, path)
    status = rows.select(F.col("node_key").alias("id"), F.col("status").alias("found"), (F.col("nc") >= F.col("theta")).alias("passes"), F.col("old_status").isNotNull().alias("is_known"))

    # Sets enter at the root or at an established node; sets at a node that hasn't ripened wait on.
    if held is not None:
        ripe = rows.where("status = 'established'").select(F.col("node_key").alias("ripe_key"))
        walked = walked.where(F.col("node_key") == root).unionByName(walked.where(F.col("node_key") != root).join(ripe, F.col("node_key") == F.col("ripe_key"), "left_semi"))
    # Adaptive execution broadcasts the classes if their measured size allows it; else it splits the hot nodes near the root.
    # Every node has a class. As a left join no plan can broadcast the paths, which look as small as the file of their sets.
    judged = walked.join(status, "id", "left")
    # A set reaches the nodes down to its first one that is not established (a leaf at the latest).
    own = Window.partitionBy("items", "node_key", "depth")
    judged = judged.withColumn("end", F.min(F.when(F.col("found") != "established", F.col("at"))).over(own)).where("at <= end").persist(StorageLevel.MEMORY_AND_DISK)
    reached = judged.groupBy(F.col("id").alias("node_key")).agg(F.first("items").alias("items"), F.first("at").alias("at"))
    # A node that was known is reached: its ancestors are established and stay so.
    visited = rows.join(reached, "node_key", "left").where("old_status IS NOT NULL OR items IS NOT NULL")
    state = _kept(visited, step, tax, cfg)
    if cfg.visit == "touched" and nodes is not None:
        state = state.unionByName(nodes.join(rows.select("node_key"), "node_key", "left_anti").select(state.columns))
    _rows_of(state, _waiting(judged, held, rows, root, cfg)).write.parquet(f"{path}/part-0")
    if cfg.phantoms != "none" and cfg.noise != "none":
        _write_phantoms(spark, path, rows, nodes, step, eps, tax, cfg)
    rows.unpersist()
    judged.unpersist()
    return read_state(spark, path)


def _reached(sets: DataFrame, walked: DataFrame, rows: DataFrame, tax: Taxonomy, cfg: ReleaseConfig) -> DataFrame:
    """The counted nodes that sets reach in a first step from which none waits on, with the place of their cut in the path of their items.

    Only inner nodes that are not established stop a set, so only they meet the paths; where there is none, every node is reached.
    """
    placed = rows.withColumn("at", F.col("depth") - 1)
    stops = rows.where("NOT leaf AND status <> 'established'").select(F.col("node_key").alias("id"))
    if stops.isEmpty():
        return placed
    ends = walked.select("items", "at", "id").join(stops, "id", "left_semi").groupBy("items").agg(F.min("at").alias("end"))
    met = sets.select("items").join(ends.hint("merge"), "items", "left").select("end", F.posexplode(cuts.path_of_items(tax, cfg.order, cfg.secret)).alias("at", "p"))
    return placed.join(met.where("end IS NULL OR at <= end").select(F.col("p.id").alias("node_key")).distinct(), "node_key", "left_semi")


def _kept(visited: DataFrame, step: int, tax: Taxonomy, cfg: ReleaseConfig) -> DataFrame:
    """What a step remembers of the nodes that were reached, with their cuts."""
    if cfg.mode == "strict":
        keep = visited.where(F.when(F.col("leaf"), F.col("old_status").isNotNull() | (F.col("nc") >= F.col("theta"))).otherwise(F.col("status") == "established"))
    elif cfg.retain_semi:
        keep = visited.where("status <> 'pruned'")
    else:
        keep = visited.where("status IN ('leaf', 'established')")
    cut = F.coalesce("old_cut", cuts.cut_of_items(tax, cfg.order, cfg.secret))
    rows = keep.select(names(NODES)[0], "parent_key", cut.alias("cut"), "depth", "leaf", "n_internal", "eps", "rest", "status", F.coalesce("first_step", F.lit(step)).alias("first_step"), F.lit(step).alias("last_step"), "visits", "sum_inv_alpha", "psum", "nc", "alpha", "theta", "phantom")
    return rows.select(names(NODES))


def _waiting(judged: DataFrame, held: DataFrame | None, rows: DataFrame, root: Column, cfg: ReleaseConfig) -> DataFrame | None:
    """Sets that wait: in strict mode at their deepest established node, else at the pending node they stopped at."""
    strict = cfg.mode == "strict"
    if not cfg.carry_held or not (strict or cfg.retain_semi):
        return None
    last = judged.where("at = end")
    if strict:
        # From ``at`` on they are counted again; what stands above is established.
        wait = last.where(~(F.col("leaf") & (F.col("is_known") | F.col("passes")))).select(F.when(F.col("at") == F.col("depth"), F.col("node_key")).otherwise(F.col("parent")).alias("node_key"), F.col("at").alias("depth"), "items", "cnt", "since")
    else:
        wait = last.where("found = 'pending'").select(F.col("id").alias("node_key"), (F.col("at") + 1).alias("depth"), "items", "cnt", "since")
    if held is not None:
        ripe = rows.where("status = 'established'").select(F.col("node_key").alias("ripe_key"))
        wait = wait.unionByName(held.where(F.col("node_key") != root).join(ripe, F.col("node_key") == F.col("ripe_key"), "left_anti"))
    return wait.groupBy("node_key", "depth", "items").agg(F.sum("cnt").alias("cnt"), F.min("since").alias("since"))


def _write_phantoms(spark: SparkSession, path: str, rows: DataFrame, before: DataFrame | None, step: int, eps: float, tax: Taxonomy, cfg: ReleaseConfig) -> None:
    """Empty children that noise admits, below the nodes that were expanded, and below those, until none is left. One part of the state a round."""
    state = read_state(spark, path).nodes
    columns = ["node_key", "cut", "depth", "n_internal", "rest"]
    root = spark.range(1).select(cuts.root_id(tax).alias("node_key"), F.array(F.lit(tax.root).cast("long")).alias("cut"), F.lit(0).alias("depth"), F.lit(tax.total_internal).cast("long").alias("n_internal"), F.lit(0.5).alias("rest"))
    parents, present = root.unionByName(state.where("status = 'established'").select(columns)), rows.select("node_key").unionByName(state.select("node_key"))
    if cfg.reuse_alpha and before is not None:
        # Children of nodes that were established before are counted with the whole budget if they are leaves, empty or not.
        parents = parents.join(before.where("status = 'established'").select("node_key", F.lit(True).alias("was")), "node_key", "left")
    parents = parents if "was" in parents.columns else parents.withColumn("was", F.lit(None).cast("boolean"))
    number = 0
    while True:
        number += 1
        drawn = absent_children(parents, present, step, eps, tax, cfg)
        new = {"first_step": F.lit(step), "last_step": F.lit(step), "phantom": F.lit(True), "visits": F.lit(1), "sum_inv_alpha": 1 / F.col("alpha"), "psum": F.col("nc"), "status": F.when(F.col("leaf"), "leaf").otherwise("established")}
        _rows_of(drawn.withColumns(new), None).write.parquet(f"{path}/part-{number}")
        if tax.height == 1:
            return
        parents = spark.read.parquet(f"{path}/part-{number}").where("status = 'established'").select(columns).withColumn("was", F.lit(None).cast("boolean"))
        if parents.isEmpty():
            return


def adopt(spark: SparkSession, release: DataFrame, sets: DataFrame, eps: float, tax: Taxonomy, cfg: ReleaseConfig, path: str) -> State:
    """The state after a first release (items, noisy) of any sanitizer: its itemsets are known leaves, their ancestors established.

    That is post-processing of the release. Sets beside it wait at their deepest established node, where strict series count them again.
    """
    root = cuts.root_id(tax)
    paths = release.select(root.alias("node_key"), F.lit(0).alias("depth"), "items", F.col("noisy").cast("double").alias("cnt"), F.lit(0).alias("since"))
    walked = walk(paths, tax, cfg)
    cells = walked.groupBy("id", "parent", "at", "leaf", "n_internal", "eps", "rest").agg(F.sum("cnt").alias("psum"), F.first("items").alias("items"))
    alpha = F.col("eps") * F.lit(eps)
    scale = theta(1.0, 1 / alpha, F.lit(1), alpha, "mean", cfg.sensitivity)
    nodes = cells.select(
        F.col("id").alias("node_key"), F.col("parent").alias("parent_key"), cuts.cut_at(F.col("items"), F.col("at"), tax, cfg.order, cfg.secret).alias("cut"), (F.col("at") + 1).alias("depth"), "leaf", "n_internal", "eps", "rest",
        F.when(F.col("leaf"), "leaf").otherwise("established").alias("status"), F.lit(0).alias("first_step"), F.lit(0).alias("last_step"), F.lit(1).alias("visits"), (1 / alpha).alias("sum_inv_alpha"), "psum", F.col("psum").alias("nc"), alpha.alias("alpha"),
        F.when(F.col("leaf"), cfg.c2 * scale).otherwise(cfg.c1 * scale).alias("theta"), F.lit(False).alias("phantom"),
    )
    nodes = stored(nodes)
    known = nodes.select(F.col("node_key").alias("id"), F.lit(True).alias("known"))
    own = Window.partitionBy("items")
    new = sets.select(root.alias("node_key"), F.lit(0).alias("depth"), "items", F.col("cnt").cast("long").alias("cnt"), F.lit(0).alias("since"))
    missing = walk(new, tax, cfg).join(known, "id", "left").withColumn("end", F.min(F.when(F.col("known").isNull(), F.col("at"))).over(own)).where("at = end")
    held = missing.select(F.col("parent").alias("node_key"), F.col("at").alias("depth"), "items", "cnt", "since") if cfg.carry_held and cfg.mode == "strict" else None
    _rows_of(nodes.select(names(NODES)), held).write.parquet(f"{path}/part-0")
    return read_state(spark, path)
