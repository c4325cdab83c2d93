"""A meaning-free taxonomy over items 0..n-1: consecutive groups of ``fan_out`` nodes share a parent, up to one root.

Nothing is stored: the ancestor of item x at level k is x div fan_out**k. A node is coded as level * 2**40 + ordinal.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

LEVEL = 1 << 40


@dataclass(frozen=True)
class Taxonomy:
    n: int
    fan_out: int

    def __post_init__(self) -> None:
        if self.n < 1 or self.fan_out < 2:
            raise ValueError("a taxonomy needs an item, and a fan-out of two or more")

    @property
    def height(self) -> int:
        k, width = 0, self.n
        while width > 1:
            k, width = k + 1, -(-width // self.fan_out)
        return max(k, 1)

    def level_width(self, k: int) -> int:
        return -(-self.n // self.fan_out**k)

    @property
    def root(self) -> int:
        return self.height * LEVEL

    @property
    def total_internal(self) -> int:
        return sum(self.level_width(k) for k in range(1, self.height + 1))

    def nodes(self, spark: SparkSession) -> DataFrame:
        """level, ordinal, lo, hi (items), n_children, n_internal of every node."""
        f = self.fan_out
        levels = [spark.range(self.level_width(k)).select(F.lit(k).alias("level"), F.col("id").alias("ordinal")) for k in range(self.height + 1)]
        out = levels[0]
        for more in levels[1:]:
            out = out.unionByName(more)
        size = F.pow(F.lit(f), F.col("level")).cast("long")
        lo, hi = F.col("ordinal") * size, F.least((F.col("ordinal") + 1) * size, F.lit(self.n)) - 1
        child = F.pow(F.lit(f), F.greatest(F.col("level") - 1, F.lit(0))).cast("long")
        n_children = F.when(F.col("level") == 0, 0).otherwise(F.ceil((hi + 1) / child) - F.expr(f"ordinal * {f}"))
        return out.select("level", "ordinal", lo.alias("lo"), hi.alias("hi"), n_children.cast("long").alias("n_children"), self.internal_count(F.col("level") * F.lit(LEVEL) + F.col("ordinal")).alias("n_internal"))

    def internal_count(self, code: Column) -> Column:
        """Internal nodes in the subtree of a node; 0 for an item."""
        ordinal = code.bitwiseAND(F.lit(LEVEL - 1))
        out = F.lit(0).cast("long")
        f = self.fan_out
        for k in range(self.height, 0, -1):
            end = F.least(F.lit(self.n).cast("long"), (ordinal + 1) * f**k)
            own = sum((F.floor((end + (f**j - 1)) / F.lit(f**j)) - ordinal * f ** (k - j) for j in range(1, k + 1)), F.lit(0).cast("long"))
            out = F.when(F.shiftright(code, 40) == k, own).otherwise(out)
        return out.cast("long")


def div(x: Column, by: int) -> Column:
    """Whole quotient of non-negative numbers."""
    return F.floor(x / F.lit(by)).cast("long")


def ancestor(idx: Column, k: int, fan_out: int) -> Column:
    """Ordinal of an item's ancestor at level k."""
    return div(idx, fan_out**k)


def index_items(dim: DataFrame, item: str, order: str | Column | None = None) -> DataFrame:
    """Dense 0-based index of a public item list (one row an item), in the order of the items or of a given key.

    The list is range-partitioned and sorted; only the partitions' sizes come together, so no task sees the whole list.
    """
    key = F.col(item) if order is None else (F.col(order) if isinstance(order, str) else order)
    items = dim.select(F.col(item).cast("string").alias("item"), key.alias("key")).where("item IS NOT NULL").dropDuplicates(["item"])
    placed = items.repartitionByRange("key", "item").sortWithinPartitions("key", "item").withColumn("part", F.spark_partition_id())
    within = placed.withColumn("at", F.row_number().over(Window.partitionBy("part").orderBy("key", "item")) - 1)
    sizes = within.groupBy("part").agg(F.count(F.lit(1)).alias("size"))
    before = sizes.alias("a").join(sizes.alias("b"), F.col("b.part") < F.col("a.part"), "left").groupBy(F.col("a.part").alias("part")).agg(F.coalesce(F.sum("b.size"), F.lit(0)).alias("before"))
    return within.join(F.broadcast(before), "part").select((F.col("before") + F.col("at")).cast("int").alias("idx"), "item")


def index_shuffled(dim: DataFrame, item: str, seed: str = "dpset") -> DataFrame:
    """The same with the items in an order drawn from a seed."""
    return index_items(dim, item, F.md5(F.concat_ws("|", F.lit(seed), F.col(item).cast("string"))))
