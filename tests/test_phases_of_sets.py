"""W13 prepares a set once for both orders and all configurations, and leaves none of its measurements out."""

from __future__ import annotations

from skewjoin.operators.sizes import size_of
from skewjoin.plans import metrics
from skewjoin.queries import experiments
from skewjoin.sources import datagen as G


def test_a_set_is_counted_once_for_both_orders(spark, sf, monkeypatch):
    made, asked, rows = [], [], lambda d: sorted(map(tuple, d.select("k", "b_val", "ord").collect()))
    real = experiments.make
    monkeypatch.setattr(experiments, "make", lambda *a, **more: (made.append(a[2:]), real(*a, **more))[1])
    monkeypatch.setattr(experiments, "SETS", ("near_repeat_1n",))

    def phases(spark, build, probe, config, sizes=None, times=None):
        asked.append((config, rows(build), probe, sizes == (size_of(build), size_of(build.select("k"))), times))
        return [{"config": config, "phase": "total", "wall_ms": 1.0, "cpu_ns": 1}]

    monkeypatch.setattr(metrics, "phases", phases)
    got = experiments._phases(spark, sf).collect()
    assert made == [("near_repeat_1n",)]
    assert [(r.arrival, r.config) for r in got] == [(o, c) for o in G.ORDERS for c in experiments.CONFIGS]
    assert all(sized and times == "fp" for *_, sized, times in asked) and len({id(x[2]) for x in asked}) == 1
    for o, mine in zip(G.ORDERS, (asked[:5], asked[5:])):
        want = rows(G.make(spark, sf, "near_repeat_1n", o)[0])
        assert all(x[1] == want for x in mine)
    # How often a key comes is the same in both orders, which is why it is counted once.
    counts = [{r.k: r["count"] for r in G.make(spark, sf, "near_repeat_1n", o)[1].groupBy("k").count().collect()} for o in G.ORDERS]
    assert counts[0] == counts[1]
