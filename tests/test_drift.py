"""The change detector and the adaptive miners on scripted streams."""

import random

from closedstream.operators.drift import AdaptiveWindow, NaiveAdaptiveWindow
from closedstream.operators.measures import agreement, detection_delay, linearity
from closedstream.plans.workloads import drift_curves, strategies
from closedstream.sources.trees import pools
from closedstream.streaming.miners import advise


def bits(rng, rate, n):
    return [float(rng.random() < rate) for _ in range(n)]


def test_no_cut_without_change_and_few_buckets():
    w = AdaptiveWindow()
    assert not any(w.add(x) for x in bits(random.Random(1), 0.3, 20_000))
    assert w.width == 20_000 and w.n_buckets < 80 and abs(w.mean - 0.3) < 0.02
    again = AdaptiveWindow.load(w.dump())
    assert again.width == w.width and again.mean == w.mean


def test_cut_soon_after_a_change():
    for cut in ("fragment", "bucket"):
        w, rng = AdaptiveWindow(cut=cut), random.Random(2)
        for x in bits(rng, 0.3, 5000):
            w.add(x)
        delay = next(i for i, x in enumerate(bits(rng, 0.6, 2000)) if w.add(x))
        assert delay < 300 and w.width < 5000


def test_naive_window_agrees_on_what_changed():
    rng = random.Random(3)
    stream = bits(rng, 0.2, 300) + bits(rng, 0.9, 100)
    a, b = AdaptiveWindow(), NaiveAdaptiveWindow()
    cuts = [[i for i, x in enumerate(stream) if w.add(x)] for w in (a, b)]
    assert cuts[0] and cuts[1] and min(cuts[0]) >= 300 and min(cuts[1]) >= 300 and abs(cuts[0][0] - cuts[1][0]) < 40


def groups(pool, n, size):
    return [[(pool[(i + k) % 20], 1) for k in range(size)] for i in range(0, n, size)]


def test_both_strategies_on_the_scripted_stream():
    a, b = pools()
    m = strategies(groups(a, 80_000, 250) + groups(b, 80_000, 250))
    window, own = m["window"].curve, m["per_pattern"].curve
    for curve in (window, own):
        assert [c for n, c, *_ in curve if n <= 80_000][-1] == 20 and not any(cut for n, _, _, cut in curve if n <= 80_000)
        assert max(c for _, c, *_ in curve) == 40 and curve[-1][1] == 20
    assert detection_delay(window, 80_000) <= 0.115 * 80_000
    first = lambda curve, test: next(n for n, c, *_ in curve if n > 80_000 and test(c))
    assert first(own, lambda c: c > 20) <= first(window, lambda c: c > 20)
    assert first(own, lambda c: c == 40) <= first(window, lambda c: c == 40) <= 80_000 + 250
    assert detection_delay(own, 80_000) <= detection_delay(window, 80_000)  # single patterns fade sooner,
    full = max(n for n, c, *_ in own if c > 20)
    assert full > 80_000 + detection_delay(window, 80_000)  # all of them later
    assert m["per_pattern"].closed().keys() == m["window"].closed().keys() == set(b)


def test_per_pattern_windows_without_drift_hold_the_closed_set():
    from closedstream.operators.baselines import brute_force
    from closedstream.streaming.miners import AdaptiveClosedMiner

    rng = random.Random(5)
    pool = [(0, 1, 2, 1), (0, 1, 1), (0, 1, 2, 2), (0, 1, 2), (0, 1, 1, 2, 1), (0,)]
    for kind in ("ordered", "unordered"):
        data = [[rng.choice(pool) for _ in range(20)] for _ in range(15)]
        m = AdaptiveClosedMiner("per_pattern", kind)
        for g in data:
            m.observe([(c, 1) for c in g])
        assert m.closed() == brute_force(kind, [c for g in data for c in g])


def test_adaptive_falls_fastest_under_drift():
    a, _ = pools()
    small = [(0, 1, 1), (0, 1, 1, 1), (0, 1, 1, 2), (0, 1, 1, 1, 1)]
    stream = [[(a[(i + k) % 12], 1) for k in range(50)] for i in range(0, 6000, 50)] + [[(small[k % 4], 1) for k in range(50)] for _ in range(160)]
    c = drift_curves(stream, (4000, 5000), max_size=None)
    fall = {k: next((n for n, x in v if n > 6000 and x <= 5), 10**9) for k, v in c.items()}
    assert fall["adaptive"] < fall["sliding_4000"] < fall["sliding_5000"] < fall["incremental"]


def test_measures():
    slope, r2 = linearity([(1, 2.0), (2, 4.0), (3, 6.0)])
    assert abs(slope - 2) < 1e-9 and abs(r2 - 1) < 1e-9
    assert agreement({"a": 1}, {"a": 2, "b": 1})["recall"] == 0.5
    assert advise(True) == "IncrementalClosedMiner" and advise(False, 10) == "SlidingClosedMiner" and advise(False) == "AdaptiveClosedMiner"
