"""Hierarchy cuts as sorted arrays of node codes, and the whole expansion path of a set as one expression.

A cut covers a set if every item is below a node of the cut and every node of the cut covers an item. Expanding a node
replaces it by those of its children that cover items of the set; which node is next depends on the cut alone, so equal
sets take equal paths at every step. All expressions stay in the JVM.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark import SparkContext
from pyspark.sql import Column
from pyspark.sql import functions as F

from dpset.functions.taxonomy import LEVEL, Taxonomy, div


def bound(value: Column, body: Callable[[Column], Column]) -> Column:
    """body(value) with the value computed once, however often body uses it."""
    return F.get(F.transform(F.array(value), body), 0)


def level_of(code: Column) -> Column:
    return F.shiftright(code, 40)


def ordinal_of(code: Column) -> Column:
    return code.bitwiseAND(F.lit(LEVEL - 1))


def node_key(cut: Column) -> Column:
    """Canonical name of a cut: nodes as level.ordinal, in code order."""
    return F.array_join(F.transform(cut, lambda c: F.concat_ws(".", level_of(c).cast("string"), ordinal_of(c).cast("string"))), ",")


def node_id(cut: Column) -> Column:
    """What names a node in state, joins and noise: the md5 of its codes."""
    return F.md5(F.array_join(cut.cast("array<string>"), ","))


def is_leaf(cut: Column) -> Column:
    return F.array_max(cut) < LEVEL


def covers(code: Column, idx: Column, tax: Taxonomy) -> Column:
    """Is the item below the node?"""
    out = idx == ordinal_of(code)
    for k in range(tax.height, 0, -1):
        out = F.when(level_of(code) == k, div(idx, tax.fan_out**k) == ordinal_of(code)).otherwise(out)
    return out


def generalizes(cut: Column, items: Column, tax: Taxonomy) -> Column:
    below = F.forall(items, lambda x: F.exists(cut, lambda c: covers(c, x, tax)))
    return below & F.forall(cut, lambda c: F.exists(items, lambda x: covers(c, x, tax)))


def internal_total(cut: Column, tax: Taxonomy) -> Column:
    """The most expansions that are left."""
    return F.aggregate(cut, F.lit(0).cast("long"), lambda acc, c: acc + tax.internal_count(c))


def next_split(cut: Column, tax: Taxonomy, order: str = "coarse_first", seed: str = "dpset") -> Column:
    """The node to expand next (null for a leaf cut)."""
    inner = F.filter(cut, lambda c: c >= LEVEL)
    if order == "coarse_first":
        return bound(inner, lambda i: F.array_min(F.filter(i, lambda c: level_of(c) == level_of(F.array_max(i)))))
    if order == "left_first":
        first = lambda c: F.aggregate(F.sequence(F.lit(1), level_of(c).cast("int")), ordinal_of(c), lambda acc, _: acc * tax.fan_out)
        return F.array_min(F.transform(inner, lambda c: F.struct(first(c).alias("at"), c.alias("c"))))["c"]
    if order == "seeded":
        return F.array_min(F.transform(inner, lambda c: F.struct(F.md5(F.concat_ws("|", F.lit(seed), c.cast("string"))).alias("at"), c.alias("c"))))["c"]
    raise ValueError(f"no such order: {order}")


def children(code: Column, tax: Taxonomy) -> Column:
    """Codes of a node's children."""
    out = F.array().cast("array<bigint>")
    for k in range(tax.height, 0, -1):
        first = ordinal_of(code) * tax.fan_out
        last = F.least(first + (tax.fan_out - 1), F.lit(tax.level_width(k - 1) - 1).cast("long"))
        out = F.when(level_of(code) == k, F.transform(F.sequence(first, last), lambda o: o + F.lit((k - 1) * LEVEL))).otherwise(out)
    return out


def mask_cut(cut: Column, split: Column, mask: Column, tax: Taxonomy) -> Column:
    """The cut with split replaced by the children whose bits are set in mask (1 to 2**children - 1)."""
    chosen = F.filter(children(split, tax), lambda _, i: F.getbit(mask, i) == 1)
    return F.array_sort(F.concat(F.filter(cut, lambda c: c != split), chosen))


def child_cut(cut: Column, split: Column, items: Column, tax: Taxonomy) -> Column:
    """The cut with split replaced by those of its children that cover an item."""
    chosen = F.filter(children(split, tax), lambda c: F.exists(items, lambda x: covers(c, x, tax)))
    return F.array_sort(F.concat(F.filter(cut, lambda c: c != split), chosen))


def path_cuts(items: Column, tax: Taxonomy, order: str = "coarse_first", seed: str = "dpset") -> Column:
    """The cuts of a set's path, below the root, in order; the last is the set itself.

    Coarse first: after the j-th node of level k the cut holds the ancestors at level k - 1 under the first j nodes and
    the rest of level k. Other orders step through next_split.
    """
    f = tax.fan_out
    if order != "coarse_first":
        start = F.struct(F.array(F.lit(tax.root).cast("long")).alias("cut"), F.array().cast("array<array<bigint>>").alias("path"))
        most = F.size(items) * tax.height

        def step(acc: Column, _: Column) -> Column:
            split = next_split(acc["cut"], tax, order, seed)
            return F.when(is_leaf(acc["cut"]), acc).otherwise(bound(child_cut(acc["cut"], split, items, tax), lambda c: F.struct(c.alias("cut"), F.array_append(acc["path"], c).alias("path"))))

        return F.aggregate(F.sequence(F.lit(1), most), start, step)["path"]

    def level(upper: Column, lower: Column, k: int) -> Column:
        def cut(a: Column, j: Column) -> Column:
            done = F.transform(F.filter(lower, lambda x: div(x, f) <= a), lambda x: x + F.lit((k - 1) * LEVEL))
            return F.concat(done, F.transform(F.slice(upper, j + 2, F.size(upper)), lambda x: x + F.lit(k * LEVEL)))

        return F.transform(upper, cut)

    def at(k: int) -> Column:
        return F.array_distinct(F.transform(items, lambda x: div(x, f**k)))

    def part(k: int) -> Column:
        return bound(F.struct(at(k).alias("u"), at(k - 1).alias("l")), lambda s: level(s["u"], s["l"], k))

    return F.flatten(F.array(*[part(k) for k in range(tax.height, 0, -1)]))


_MADE: dict[tuple, Column] = {}


def once_made(key: tuple, make: Callable[[], Column]) -> Column:
    """Large expressions over column names are built once a context: a series uses them at every step."""
    key = (id(SparkContext._active_spark_context), *key)
    if key not in _MADE:
        _MADE[key] = make()
    return _MADE[key]


def path_of_items(tax: Taxonomy, order: str, seed: str) -> Column:
    """The path of the column ``items``."""
    return once_made(("path", tax, order, seed), lambda: path(F.col("items"), tax, order, seed))


def cut_of_items(tax: Taxonomy, order: str, seed: str) -> Column:
    """The cut at place ``at`` of the path of the column ``items``."""
    return once_made(("cut", tax, order, seed), lambda: cut_at(F.col("items"), F.col("at"), tax, order, seed))


def path(items: Column, tax: Taxonomy, order: str = "coarse_first", seed: str = "dpset", most: Column | None = None) -> Column:
    """Array of (id, parent, n_internal, leaf, eps, rest) below the root, for a budget of 1 per step. ``most``: so many nodes from the root on.

    Half of the budget tests inner nodes, in equal parts of what is left by the expansions that may follow: an inner node
    is counted with its parent's part, a leaf with all that its path hasn't used. Cuts stay inside the expression; cut_at gives one.
    """

    def steps(cuts: Column) -> Column:
        def add(acc: Column, cut: Column) -> Column:
            def node(s: Column) -> Column:
                n, leaf = s["n"], s["n"] == 0
                rest = acc["rest"] * (1 - 1 / acc["n"])
                row = F.struct(
                    s["id"].alias("id"), acc["id"].alias("parent"), n.alias("n_internal"), leaf.alias("leaf"),
                    F.when(leaf, 0.5 + acc["rest"]).otherwise(acc["rest"] / acc["n"]).alias("eps"), F.when(leaf, 0.0).otherwise(rest).alias("rest"),
                )
                return F.struct(s["id"].alias("id"), n.alias("n"), rest.alias("rest"), F.array_append(acc["path"], row).alias("path"))

            return bound(F.struct(node_id(cut).alias("id"), internal_total(cut, tax).alias("n")), node)

        none = F.array().cast("array<struct<id:string,parent:string,n_internal:bigint,leaf:boolean,eps:double,rest:double>>")
        start = F.struct(root_id(tax).alias("id"), F.lit(tax.total_internal).cast("long").alias("n"), F.lit(0.5).alias("rest"), none.alias("path"))
        return F.aggregate(cuts, start, add)["path"]

    whole = path_cuts(items, tax, order, seed)
    return bound(whole if most is None else F.slice(whole, F.lit(1), most), steps)


def cut_at(items: Column, at: Column, tax: Taxonomy, order: str = "coarse_first", seed: str = "dpset") -> Column:
    """The cut at one place of a set's path."""
    return F.get(path_cuts(items, tax, order, seed), at)


def cut_on(items: Column, depth: int, tax: Taxonomy, order: str = "coarse_first", seed: str = "dpset") -> Column:
    """cut_at for a depth that is known when the plan is made; null beyond the path. Coarse first makes this one cut only, not the whole path."""
    if order != "coarse_first":
        return cut_at(items, F.lit(depth), tax, order, seed)
    f = tax.fan_out

    def of_level(k: int, upper: Column, lower: Column, j: Column) -> Column:
        done = bound(F.get(upper, j), lambda a: F.transform(F.filter(lower, lambda x: div(x, f) <= a), lambda x: x + F.lit((k - 1) * LEVEL)))
        return F.concat(done, F.transform(F.slice(upper, j + 2, F.size(upper)), lambda x: x + F.lit(k * LEVEL)))

    def at(k: int) -> Column:
        return F.array_distinct(F.transform(items, lambda x: div(x, f**k)))

    if depth == 0:
        return F.transform(at(tax.height - 1), lambda x: x + F.lit((tax.height - 1) * LEVEL))

    def chosen(s: Column) -> Column:
        out, before = F.when(F.lit(False), F.array().cast("array<bigint>")), F.lit(0)
        for k in range(tax.height, 0, -1):
            upto = before + F.size(s[f"l{k}"])
            out = out.when(F.lit(depth) < upto, of_level(k, s[f"l{k}"], s[f"l{k - 1}"], F.lit(depth) - before))
            before = upto
        return out

    return bound(F.struct(*[at(k).alias(f"l{k}") for k in range(tax.height, -1, -1)]), chosen)


def root_id(tax: Taxonomy) -> Column:
    return F.md5(F.lit(str(tax.root)))


def root_key(tax: Taxonomy) -> str:
    return f"{tax.height}.0"
