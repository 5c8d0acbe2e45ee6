"""DataFrame forms against the plain ones and brute force; streaming; every registered query runs."""

import glob
import os

import pytest
from pyspark.sql import functions as F

from closedstream.functions import patterns as P, trees
from closedstream.operators import galois, maintain, mining
from closedstream.operators.baselines import LabelledBatchBaseline, brute_force
from closedstream.operators.relaxed import Linear, Logarithmic
from closedstream.sources import trees as src
from closedstream.streaming import miners, trees as windows

DATA = [(0, 1, 2, 1), (0, 1, 1), (0, 1, 2, 2), (0, 1, 2), (0,), (0, 1, 1), (0, 1, 1, 2, 1)]


def frame(spark, rows):
    return spark.createDataFrame([(i, list(r)) for i, r in enumerate(rows)], "tid long, code array<int>")


def held(df):
    return {tuple(r.code): r.support for r in df.collect()}


@pytest.mark.parametrize("strategy", ("enumerate", "occurrence", "candidates"))
@pytest.mark.parametrize("kind", ("ordered", "unordered"))
def test_strategies_equal_brute_force(spark, kind, strategy):
    got = mining.BatchClosedMiner(kind, 1, strategy=strategy).mine(frame(spark, DATA))
    assert held(got) == brute_force(kind, DATA)


@pytest.mark.parametrize("strategy", ("enumerate", "candidates"))
def test_itemsets_and_sequences(spark, strategy):
    items = [(1, 2, 3), (1, 2), (2, 3), (4,)]
    assert held(mining.BatchClosedMiner("itemset", 1, strategy=strategy).mine(frame(spark, items))) == brute_force("itemset", items)
    rows = [(1, 2, -1, 3), (1, -1, 3), (3,)]
    assert held(mining.BatchClosedMiner("sequence", 1, strategy=strategy).mine(frame(spark, rows))) == brute_force("sequence", rows)


def test_the_strategy_is_chosen_by_occurrences(spark):
    star, small = frame(spark, [(0, *[1] * 20)]), frame(spark, DATA)
    assert mining.choose(mining.compact(small)) == "enumerate" and mining.choose(mining.compact(star)) == "candidates"
    assert mining.choose(mining.compact(star), min_sup=2) == "occurrence"
    assert held(mining.BatchClosedMiner("ordered", 1, strategy="auto").mine(star)) == {(0, *[1] * 20): 1}
    for code in [*DATA, (0, *[1] * 6), (0, 1, 2, 3, 3, 1)]:
        for k in (None, 3):
            size = k or len(code)
            assert P.occurrences(code, k) == sum(1 for _ in connected(code, size))
    wide = (0, *[d for _ in range(25) for d in (1, 2, 2, 3, 2)])
    with pytest.raises(P.TooMany):
        P.subpatterns("ordered", wide, 9)


def connected(code, size):
    import itertools

    parent = {i: max((j for j in range(i) if code[j] == code[i] - 1), default=None) for i in range(len(code))}
    for n in range(1, size + 1):
        for m in itertools.combinations(range(len(code)), n):
            if all(parent[i] in m for i in m[1:]):
                yield m


def test_labelled_trees(spark):
    """With labels: baseline against definitions, containment and common subtrees, both kinds."""
    import random

    rng = random.Random(3)
    for kind in ("ordered", "unordered"):
        data = []
        for _ in range(6):
            code = [0]
            for _ in range(rng.randint(1, 4)):
                code.append(rng.randint(1, code[-1] + 1))
            data.append(P.labelled_normal(kind, tuple(code), tuple(rng.choice("ab") for _ in code)))
        every = {x for d in data for x in P.labelled(*d, 4, kind)}
        support = {x: sum(P.labelled_contains(kind, d, x) for d in data) for x in every}
        truth = {x: s for x, s in support.items() if not any(y != x and support[y] == s and P.labelled_contains(kind, y, x) for y in every if len(y[0]) > len(x[0]))}
        rows = spark.createDataFrame([(i, list(c), list(l)) for i, (c, l) in enumerate(data)], "tid long, code array<int>, labels array<string>")
        got = {(tuple(r.code), tuple(r.labels)): r.support for r in LabelledBatchBaseline(4, kind=kind).mine(rows).collect()}
        assert got == truth
        for a, b in zip(data, data[1:]):
            both = {x for x in P.labelled(*a, 9, kind) if P.labelled_contains(kind, b, x)}
            assert P.labelled_common(kind, a, b) == {x for x in both if not any(x != y and P.labelled_contains(kind, y, x) for y in both)}
    assert {tuple(r.code): r.support for r in LabelledBatchBaseline(4, kind="unordered").mine(frame(spark, [P.canonical(t) for t in DATA])).collect()} == brute_force("unordered", DATA, 1, 4)


def test_star_runs_by_candidates(spark):
    star = (0, *[1] * 20)
    assert held(mining.BatchClosedMiner("ordered", 1, strategy="candidates").mine(frame(spark, [star]))) == {star: 1}


def test_edge_inputs(spark):
    empty = frame(spark, DATA).limit(0)
    assert held(mining.BatchClosedMiner("ordered", 1).mine(empty)) == {}
    assert held(mining.BatchClosedMiner("ordered", 99).mine(frame(spark, DATA))) == {}
    assert held(mining.BatchClosedMiner("ordered", 0.5).mine(frame(spark, DATA))) == brute_force("ordered", DATA, 4)


def test_lookahead_drops_what_larger_patterns_absorb(spark):
    one = frame(spark, [(0, 1, 2, 3)])
    assert held(mining.BatchClosedMiner("ordered", 1, 2).mine(one)) == {(0, 1): 1}
    assert held(mining.BatchClosedMiner("ordered", 1, 2, horizon="lookahead").mine(one)) == {}


def test_native_reductions_and_nodes(spark):
    for r in frame(spark, DATA).select("code", trees.reductions("code").alias("r"), trees.components("code").alias("c"), trees.is_valid("code").alias("v")).collect():
        code = tuple(r.code)
        assert {tuple(x) for x in r.r} == P.reductions("ordered", code) and [tuple(x) for x in r.c] == P.children(code) and r.v
    n = {(r.tid, r.pos): (r.parent_pos, r.n_children) for r in trees.nodes(frame(spark, DATA), "tid").collect()}
    assert n[(0, 0)] == (None, 2) and n[(0, 2)] == (1, 0)
    parents = spark.createDataFrame([(1, 10, None, 0), (1, 11, 10, 1), (1, 12, 11, 1), (1, 13, 10, 2)], "t long, n long, p long, o int")
    assert trees.from_parents(parents, "t", "n", "p", "o").first().code == [0, 1, 2, 1]


@pytest.mark.parametrize("method", ("expand", "intersect"))
def test_merge_and_remove(spark, method):
    m = mining.BatchClosedMiner("ordered", 1)
    a, b = m.mine(frame(spark, DATA[:4])), m.mine(frame(spark, DATA[4:]))
    both = maintain.merge(a, b, "ordered", method)
    assert held(both) == brute_force("ordered", DATA)
    assert held(maintain.remove(both, b)) == brute_force("ordered", DATA[:4])
    assert held(maintain.remove(both, b, check="intersection", txns=frame(spark, DATA[:4]))) == brute_force("ordered", DATA[:4])
    assert held(maintain.support_of(both, spark.createDataFrame([([0, 1],), ([0, 1, 2, 3],)], "code array<int>"))) == {(0, 1): 6, (0, 1, 2, 3): 0}


def test_galois(spark):
    d = frame(spark, DATA)
    assert {r.tid for r in galois.tau(d, "ordered", [(0, 1, 1), (0, 1, 2)]).collect()} == {0, 2, 6}
    assert not galois.is_closed(d, "ordered", (0, 1, 2, 3))
    truth = brute_force("ordered", DATA)
    for t in [(0, 1, 1), (0, 1, 2), (0, 1, 1, 2)]:
        assert galois.is_closed(d, "ordered", t) == (t in truth)


def test_relaxed_is_a_subset_and_converges(spark):
    found = mining.frequent(mining.compact(frame(spark, DATA)))
    exact = held(mining.closed(found))
    for scale in (Linear(2), Linear(4), Logarithmic(3)):
        assert held(mining.closed(found, relax=scale, total=len(DATA))).items() <= exact.items()
    assert held(mining.closed(found, relax=Linear(len(DATA) + 1), total=len(DATA))) == exact
    assert held(mining.closed(found, relax=Logarithmic(None), total=len(DATA))) == exact


def test_labelled_baseline_with_one_label(spark):
    got = {tuple(r.code): r.support for r in LabelledBatchBaseline(4).mine(frame(spark, DATA)).collect()}
    assert got == brute_force("ordered", DATA, 1, 4)


def test_sources(spark, data):
    assert src.session_trees(spark, data).count() == 397
    d = src.dense_tid(src.order_trees(spark, data).withColumnRenamed("tid", "k"), "k")
    assert sorted(r.tid for r in d.select("tid").collect()) == list(range(1473))
    assert src.page_trees(spark, data).filter(~trees.is_valid("code")).count() == 0
    assert src.hierarchy_trees(spark, data).filter(~trees.is_valid("code")).count() == 0


@pytest.mark.parametrize("how", ({}, {"small": 1}, {"small": 4}, {"method": "expand"}, {"method": "intersect"}))
@pytest.mark.parametrize("sliding", (False, True))
def test_miners_equal_remining(spark, tmp_path, sliding, how):
    """By the driver, as DataFrames, by turns, and by merges of closed sets."""
    parts = [DATA[:3], DATA[3:5], [], DATA[5:]]
    m = miners.SlidingClosedMiner(spark, str(tmp_path / "s"), window=2, **how) if sliding else miners.IncrementalClosedMiner(spark, str(tmp_path / "i"), **how)
    for e, part in enumerate(parts):
        m.update(frame(spark, part), e)
        kept = parts[max(0, e - 1) : e + 1] if sliding else parts[: e + 1]
        assert held(m.closed()) == brute_force("ordered", [t for p in kept for t in p])
    m.update(frame(spark, parts[-1]), len(parts) - 1)  # a replayed epoch changes nothing
    kept = parts[-2:] if sliding else parts
    assert held(m.closed()) == brute_force("ordered", [t for p in kept for t in p])


def test_adaptive_state_by_epoch(spark, tmp_path):
    """A miner that starts anew from the written state goes on where the other was; a replayed epoch changes nothing."""
    for strategy in ("window", "per_pattern"):
        options = {"strategy": strategy, "spark": spark, "path": str(tmp_path / strategy), "group": 2}
        a, whole = miners.AdaptiveClosedMiner(**options), miners.AdaptiveClosedMiner(strategy, group=2)
        a.step(frame(spark, DATA[:4]), 0)
        b = miners.AdaptiveClosedMiner(**options)
        for _ in range(2):
            b.step(frame(spark, DATA[4:]), 1)
            truth = brute_force("ordered", DATA)
            assert b.seen == len(DATA) and b.closed().keys() == truth.keys() and (strategy == "per_pattern" or b.closed() == truth)
        for part in (DATA[:4], DATA[4:]):
            whole.update(frame(spark, part))
        assert whole.closed() == b.closed()


def test_relaxed_support_in_the_adaptive_miner():
    from collections import Counter

    scale, m = Linear(3), miners.AdaptiveClosedMiner("window", relax=Linear(3))
    m.observe(list(Counter(DATA).items()))
    from closedstream.operators import lattice

    found = lattice.expand("ordered", brute_force("ordered", DATA))
    assert m.closed() == lattice.close("ordered", found, lambda s: scale.at(s, len(DATA)))


def test_structured_streaming(spark, data, tmp_path):
    """One file a day; the watermark closes a day's trees, the last day stays open; late events beyond it are dropped."""
    e = spark.read.parquet(f"{data}/events.parquet").filter("ts < timestamp_ntz'2024-01-05'")
    for day in range(1, 5):
        e.filter(F.dayofmonth("ts") == day).coalesce(1).write.parquet(str(tmp_path / f"d{day}"))
        (f,) = glob.glob(str(tmp_path / f"d{day}" / "*.parquet"))
        os.makedirs(tmp_path / "in", exist_ok=True)
        os.rename(f, tmp_path / "in" / f"{day}.parquet")
        os.utime(tmp_path / "in" / f"{day}.parquet", (day * 1000, day * 1000))
    m = miners.IncrementalClosedMiner(spark, str(tmp_path / "state"), max_size=4)
    q = m.start(windows.tumbling(windows.events(spark, str(tmp_path / "in"))).select("code"), str(tmp_path / "cp")).outputMode("append").trigger(availableNow=True).start()
    q.awaitTermination()
    done = windows.tumbling(e.filter("ts < timestamp_ntz'2024-01-04'"), None)
    assert held(m.closed()) == held(mining.BatchClosedMiner("ordered", 1, 4).mine(done))


def test_entry(spark):
    import __spark_entry__ as entry

    assert entry.entry(spark).count() > 0
    assert set(entry.oracle_sql()) <= set(entry.queries())
