"""Worked examples and invariants of the release method."""

import math

import pytest
from pyspark.sql import functions as F

from dpset.config import ReleaseConfig
from dpset.functions import budget, cuts, noise
from dpset.functions.taxonomy import LEVEL, Taxonomy
from dpset.operators import baselines, counting, psum, series
from dpset.plans import partition
from dpset.sources import records

FOUR = Taxonomy(4, 2)


def sets(spark, *rows):
    return spark.createDataFrame([(list(r), n) for r, n in rows], "items array<int>, cnt bigint")


def batches(spark, *steps):
    rows = [(i, list(r)) for i, batch in enumerate(steps) for r in batch]
    return records.group_sets(spark.createDataFrame(rows, "step int, items array<int>"))


def found(release):
    return {tuple(r["items"]): r["copies"] for r in release.collect()}


FRUIT = ([(0, 1, 2, 3), (0, 2), (2, 3), (0, 3)], [(1, 2, 3), (2, 3), (0, 3)])


@pytest.mark.parametrize("cfg", [ReleaseConfig.exact(updates=1), ReleaseConfig.exact(updates=1, mode="printed", visit="touched", retain_semi=True), ReleaseConfig.exact(updates=1, order="left_first")])
def test_fruit_baskets_without_noise(spark, cfg):
    out = series.run(spark, batches(spark, *FRUIT), FOUR, cfg)
    assert found(out.releases[0]) == {(0, 1, 2, 3): 1, (0, 2): 1, (2, 3): 1, (0, 3): 1}
    assert found(out.releases[1]) == {(0, 3): 2, (2, 3): 2, (1, 2, 3): 1, (0, 2): 1, (0, 1, 2, 3): 1}


def test_what_a_cut_generalizes(spark):
    rows = spark.createDataFrame([([0, 1],), ([0, 2],)], "items array<int>")
    cut = lambda *codes: F.array(*[F.lit(c).cast("long") for c in codes])
    got = rows.select(*[cuts.generalizes(cut(*c), F.col("items"), FOUR).alias(n) for n, c in (("left", [LEVEL]), ("root", [2 * LEVEL]), ("both", [LEVEL, LEVEL + 1]))]).collect()
    assert [tuple(r) for r in got] == [(True, True, False), (False, True, True)]


def test_budget_parts_of_paths(spark):
    rows = spark.createDataFrame([([0],), ([0, 2],)], "items array<int>")
    paths = [[(p["leaf"], p["eps"]) for p in r[0]] for r in rows.select(cuts.path(F.col("items"), FOUR)).collect()]
    assert paths[0] == [(False, pytest.approx(1 / 6)), (True, pytest.approx(5 / 6))]
    assert paths[1] == [(False, pytest.approx(1 / 6)), (False, pytest.approx(1 / 6)), (True, pytest.approx(2 / 3))]


def test_expand_threshold_of_two_visits(spark):
    eps, c1 = 0.5, 1.5
    got = spark.range(1).select(budget.theta(c1, F.lit(2 * 6 / eps), F.lit(2), F.lit(eps / 6)).alias("t")).first()["t"]
    assert got == pytest.approx(6 * math.sqrt(2) * c1 / eps)


def test_a_pending_node_ripens_with_its_held_sets(spark):
    """Two records wait at a node; two more make it pass. With carry on, its leaves hold all four."""
    data = batches(spark, [(0, 1)] * 1 + [(0,)], [(0, 1)] * 2)
    # alpha at the root is eps'/6 = 1, so the threshold is sqrt(2) * c1: between two and three records.
    cfg = ReleaseConfig(eps=12, updates=1, c1=2.5 / math.sqrt(2), c2=0.0, noise="none", phantoms="none", mode="printed", visit="touched", retain_semi=True)
    on = series.run(spark, data, FOUR, cfg)
    assert found(on.releases[0]) == {}
    assert sum(found(on.releases[1]).values()) == 4
    off = series.run(spark, data, FOUR, cfg.but(carry_held=False))
    assert sum(found(off.releases[1]).values()) == 2
    strict = series.run(spark, data, FOUR, cfg.but(mode="strict", visit="known", retain_semi=False))
    assert sum(found(strict.releases[1]).values()) == 4


def test_sums_over_step_ranges(spark):
    counts = spark.createDataFrame([(i, "v", float(x)) for i, x in enumerate((5, -1, 3, 2))], "step int, node_key string, nc double")
    got = [psum.between(counts, m, n).first()["psum"] for m, n in ((0, 3), (1, 2), (2, 2), (0, 0))]
    assert got == [9, 2, 3, 5]


def test_taxonomy_widths():
    assert [Taxonomy(7, 3).level_width(k) for k in range(3)] == [7, 3, 1]
    assert [Taxonomy(25, 4).level_width(k) for k in range(4)] == [25, 7, 2, 1]
    assert Taxonomy(25, 4).total_internal == 10
    assert Taxonomy(41_270, 10).total_internal == 4_588


def test_records_from_untidy_pairs(spark):
    index = spark.createDataFrame([(0, "a"), (1, "b")], "idx int, item string")
    rows = [("r1", "a"), ("r1", "a"), ("r1", None), ("r1", "zzz"), ("r2", None), ("r3", "zzz"), ("r3", "b")]
    pairs = spark.createDataFrame(rows, "rid string, item string")
    assert {r["rid"]: r["items"] for r in records.from_pairs(pairs, index).collect()} == {"r1": [0], "r3": [1]}
    assert {r["rid"]: r["items"] for r in records.from_pairs(pairs, index, "other").collect()} == {"r1": [0, 2], "r3": [1, 2]}
    with pytest.raises(Exception, match="outside the universe"):
        records.from_pairs(pairs, index, "error").collect()
    with pytest.raises(Exception, match="without an id"):
        records.from_pairs(spark.createDataFrame([(None, "a")], "rid string, item string"), index).collect()


def test_bound_and_replay(spark):
    cfg = ReleaseConfig(eps=10, updates=1)
    s = series.Series(spark, FOUR, cfg)
    one = sets(spark, ((0, 3), 40))
    first = found(s.apply(0, one))
    assert found(s.apply(0, sets(spark, ((1,), 999)))) == first
    s.apply(1, one)
    with pytest.raises(budget.UpdateRefused):
        s.apply(2, one)
    assert sum(s.spent.values()) == pytest.approx(10)


def test_strategies_agree_and_order_does_not_change_leaves(spark):
    data = sets(spark, ((0, 1, 2, 3), 5), ((0, 2), 1), ((2, 3), 9), ((0, 5, 8), 4), ((7,), 2))
    tax = Taxonomy(9, 2)
    for theta in (0.0, 5.0):
        a, b = (sorted(map(tuple, f(data, tax, theta).collect())) for f in (partition.one_shot, partition.rounds))
        assert a == b
    leaves = [found(series.static_release(spark, data, tax, ReleaseConfig.exact(order=o))) for o in ("coarse_first", "left_first", "seeded")]
    assert leaves[0] == leaves[1] == leaves[2] and leaves[0][(2, 3)] == 9


def test_path_budgets_sum_to_the_step(spark):
    rows = spark.createDataFrame([([0, 4, 8],), ([1],), (list(range(9)),)], "items array<int>")
    tax = Taxonomy(9, 2)
    for order in ("coarse_first", "left_first"):
        sums = rows.select(F.aggregate(cuts.path(F.col("items"), tax, order), F.lit(0.0), lambda a, p: a + p["eps"]).alias("x")).collect()
        assert [r["x"] for r in sums] == pytest.approx([1.0] * 3)


def test_neighbours_differ_by_one_on_one_path(spark):
    base = [((0, 2), 3), ((1, 3), 2)]
    a = {r["node_key"]: r["cnt"] for r in partition.one_shot(sets(spark, *base), FOUR).collect()}
    b = {r["node_key"]: r["cnt"] for r in partition.one_shot(sets(spark, *base, ((0, 1), 1)), FOUR).collect()}
    assert sorted(b[k] - a.get(k, 0) for k in b if b[k] != a.get(k, 0)) == [1, 1]


def test_same_secret_same_release(spark):
    data = sets(spark, ((0, 2), 30), ((1, 3), 20), ((2,), 4))
    cfg = ReleaseConfig(eps=5)
    one = {tuple(r["items"]): r["noisy"] for r in series.static_release(spark, data, FOUR, cfg).collect()}
    two = {tuple(r["items"]): r["noisy"] for r in series.static_release(spark, data.repartition(7), FOUR, cfg).collect()}
    assert one == two
    other = {tuple(r["items"]): r["noisy"] for r in series.static_release(spark, data, FOUR, cfg.but(secret="x")).collect()}
    assert one != other


def test_phantom_samplers_agree(spark):
    """Mean number of admitted empty itemsets over many secrets, exact against sparse, and the tail of their counts."""
    from dpset.operators.phantoms import absent_children

    tax = Taxonomy(8, 8)
    parents = spark.createDataFrame([(f"p{i}", [tax.root], 0, 1, 0.5, False) for i in range(300)], "node_key string, cut array<bigint>, depth int, n_internal bigint, rest double, was boolean")
    none = spark.createDataFrame([], "node_key string")
    sparse = absent_children(parents, none, 0, 1.0, tax, ReleaseConfig(eps=1, phantoms="binomial", c2=2.0)).agg(F.count(F.lit(1)).alias("n"), F.avg(F.col("nc") - F.col("theta")).alias("over")).first()
    expected = 255 * math.exp(-math.sqrt(2) * 2) / 2
    assert sparse["n"] / 300 == pytest.approx(expected, rel=0.1)
    assert sparse["over"] == pytest.approx(1.0, rel=0.1)
    exact = [absent_children(parents.limit(1), none, 0, 1.0, tax, ReleaseConfig(eps=1, c2=2.0, secret=str(k))).count() for k in range(8)]
    assert sum(exact) / 8 == pytest.approx(expected, rel=0.5)


def test_noise_moments(spark):
    x = spark.range(40_000).select(noise.laplace(noise.uniform("t", F.col("id")), 2.0).alias("l"), noise.geometric(noise.uniform("t", F.col("id")), 2.0).alias("g"))
    r = x.agg(F.avg("l"), F.var_pop("l"), F.avg((F.col("l") >= 4).cast("int")), F.avg("g"), F.var_pop("g")).first()
    q = math.exp(-0.5)
    assert r[0] == pytest.approx(0, abs=0.06) and r[1] == pytest.approx(8, rel=0.05) and r[2] == pytest.approx(math.exp(-2) / 2, rel=0.1)
    assert r[3] == pytest.approx(0, abs=0.06) and r[4] == pytest.approx(2 * q / (1 - q) ** 2, rel=0.05)


def test_mean_and_current_thresholds_agree_under_even_budgets(spark):
    data = batches(spark, [(0, 2)] * 30 + [(1,)] * 9, [(0, 2)] * 5 + [(3,)] * 8)
    a, b = (found(series.run(spark, data, FOUR, ReleaseConfig(eps=8, updates=1, scheme=s)).releases[1]) for s in ("mean", "current"))
    assert a == b


def test_refresh_starts_like_the_static_release(spark):
    data = batches(spark, [(0, 2)] * 30, [(1,)] * 20)
    cfg = ReleaseConfig(eps=8, updates=1)
    first = found(baselines.full_refresh(spark, data, FOUR, cfg).where("step = 0"))
    assert first == found(series.static_release(spark, data.where("step = 0"), FOUR, cfg, 4.0))


def test_workload_answers_agree(spark):
    rows = sets(spark, ((0, 2), 3), ((0, 1, 2), 4), ((3,), 5)).withColumnRenamed("cnt", "copies")
    q = counting.random_workload(spark, FOUR, 40, 3)
    answers = [sorted(map(tuple, f(rows, q, "copies").collect())) for f in (counting.count_matching, counting.count_bitmask, counting.count_inverted)]
    assert answers[0] == answers[1] == answers[2]


def test_composition_and_policies():
    assert budget.compose([1, 2], "sequential") == 3 and budget.compose([1, 2], "parallel") == 2
    for rule in ("split", "halving", "telescoping"):
        assert sum(budget.policy(rule, 1.0, 20, i) for i in range(21)) <= 1 + 1e-9
    assert sum(budget.policy("full", 1.0, 20, i) for i in range(21)) == 21
    assert budget.critical_c(10) == pytest.approx(4.41, abs=0.01)
