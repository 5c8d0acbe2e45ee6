"""Closed itemsets where listing all subsets of a set is out of the question."""

import itertools
import random

from pyspark.sql import functions as F

from closedstream.operators import itemsets, lattice, maintain, mining
from closedstream.operators.baselines import brute_force
from closedstream.plans import catalogue


def frame(spark, rows):
    return spark.createDataFrame([(i, list(r)) for i, r in enumerate(rows)], "tid long, code array<int>")


def held(df):
    rows = df.collect()
    out = {tuple(r.code): r.support for r in rows}
    assert len(out) == len(rows) and all(len(r.code) == r.size for r in rows)
    return out


WIDE = [tuple(range(40)), tuple(range(40)), tuple(range(20)), (3, 50), (50,), (60,), ()]


def test_large_sets_are_mined_without_their_subsets(spark):
    want = {tuple(range(40)): 2, tuple(range(20)): 3, (3,): 4, (50,): 2}
    assert held(mining.BatchClosedMiner("itemset", 2).mine(frame(spark, WIDE))) == want


def test_small_patterns_of_large_sets(spark):
    """Of the largest size all frequent sets count; below it, those that nothing ties with."""
    rows = [*WIDE, (3, 7, 50), (3, 7, 50)]
    got = held(mining.BatchClosedMiner("itemset", 2, 3).mine(frame(spark, rows)))
    threes = {c: 3 if c[-1] < 20 else 2 for c in itertools.combinations(range(40), 3)}
    assert got == threes | {(3, 7, 50): 2, (3,): 6, (50,): 4, (3, 7): 5, (3, 50): 3}


def orders(spark, folder, sets):
    """A lineitem table whose orders have these suppliers."""
    rows = [(i, x) for i, s in enumerate(sets) for x in s]
    spark.createDataFrame(rows, "l_orderkey long, l_suppkey long").coalesce(1).write.parquet(f"{folder}/lineitem.parquet")
    return str(folder)


#: Twenty times each, so that all intersections count.
NESTED = [s for s in (range(45), range(5, 30), range(5, 20), (5, 6, 60), range(100, 130), (100, 140)) for _ in range(20)]


def inside(sets):
    """Pairs of the closed sets of NESTED, by plain comparison."""
    closed = {frozenset(s) for s in sets}
    while more := {a & b for a in closed for b in closed} - closed - {frozenset()}:
        closed |= more
    return {(a, b) for a in closed for b in closed if a < b}


def as_sets(rows):
    got = [tuple(frozenset(map(int, x.split(","))) for x in r[:2]) for r in rows]
    assert len(got) == len(set(got))
    return set(got)


def test_containment_join_of_large_sets(spark, tmp_path):
    rows = catalogue.QUERIES["containment_join_itemset"](spark, orders(spark, tmp_path, NESTED)).collect()
    assert as_sets(rows) == inside(NESTED)
    assert {r.support for r in rows if r.small == "5,6"} == {20, 40, 60}


def test_pairs_of_sets_without_their_intersections(spark):
    sets = [(1, 2), (1, 3), (1, 2, 3, 4), (2, 3, 5), (5,), ()]
    rows = itemsets.pairs(frame(spark, sets).withColumn("support", F.lit(1).cast("long"))).collect()
    assert sorted((tuple(r.sub_code), tuple(r.super_code)) for r in rows) == [((1, 2), (1, 2, 3, 4)), ((1, 3), (1, 2, 3, 4)), ((5,), (2, 3, 5))]


def test_cover_of_large_sets(spark, tmp_path):
    every = inside(NESTED)
    want = {(a, b) for a, b in every if not any((a, c) in every and (c, b) in every for _, c in every)}
    assert want < every
    assert as_sets(catalogue.QUERIES["lattice_cover_itemset"](spark, orders(spark, tmp_path, NESTED)).collect()) == want
    some = frame(spark, [(1, 2), (1, 3), tuple(range(40)), (1, 2, 3, 50), (50,)])  # without their intersections
    got = {(tuple(r.sub_code), tuple(r.super_code)) for r in maintain.cover(some, "itemset").collect()}
    assert got == {(a, b) for a in ((1, 2), (1, 3)) for b in (tuple(range(40)), (1, 2, 3, 50))} | {((50,), (1, 2, 3, 50))}


def test_cover_equals_the_plain_one(spark):
    rng = random.Random(5)
    rows = [tuple(sorted(rng.sample(range(9), rng.randint(1, 7)))) for _ in range(25)]
    closed = mining.BatchClosedMiner("itemset", 1).mine(frame(spark, rows))
    got = {(tuple(r.sub_code), tuple(r.super_code)) for r in maintain.cover(closed, "itemset", complete=True).collect()}
    assert got == lattice.cover("itemset", brute_force("itemset", rows))


def closed(spark, rows):
    return mining.BatchClosedMiner("itemset", 1).mine(frame(spark, rows))


def test_merge_of_large_sets(spark):
    a, b = WIDE[::2], [*WIDE[1::2], tuple(range(10, 60))]
    got = held(maintain.merge(closed(spark, a), closed(spark, b), "itemset", "expand"))
    assert got == held(closed(spark, [*a, *b])) and got[tuple(range(10, 20))] == 4
    rng = random.Random(6)
    for _ in range(3):
        a, b = ([tuple(sorted(rng.sample(range(8), rng.randint(1, 6)))) for _ in range(12)] for _ in "ab")
        assert held(maintain.merge(closed(spark, a), closed(spark, b), "itemset", "expand")) == brute_force("itemset", [*a, *b])


def test_merge_keeps_the_empty_set(spark):
    one = spark.createDataFrame([([], 0, 5), ([1], 1, 2)], "code array<int>, size int, support long")
    assert held(maintain.merge(one, one, "itemset", "expand")) == {(): 10, (1,): 4}


def test_remove_of_large_sets(spark):
    gone = [WIDE[0], (3, 50), (60,)]
    left = [WIDE[1], *WIDE[2:3], *WIDE[4:5]]
    got = held(maintain.remove(closed(spark, [*gone, *left]), closed(spark, gone), "itemset"))
    assert got == held(closed(spark, left)) == {tuple(range(40)): 1, tuple(range(20)): 2, (50,): 1}
    rng = random.Random(7)
    for least in (1, 2):
        a, b = ([tuple(sorted(rng.sample(range(8), rng.randint(1, 6)))) for _ in range(12)] for _ in "ab")
        want = {c: s for c, s in brute_force("itemset", a).items() if s >= least}
        assert held(maintain.remove(closed(spark, [*a, *b]), closed(spark, b), "itemset", least)) == want


def test_remove_keeps_the_empty_set(spark):
    c, gone = (spark.createDataFrame([([], 0, n), ([1], 1, n - 1)], "code array<int>, size int, support long") for n in (5, 2))
    assert held(maintain.remove(c, gone, "itemset")) == {(): 3, (1,): 3}
