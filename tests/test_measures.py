"""Published cells recomputed, the splitter simulation against published quantiles, plans of the three queries."""

import numpy as np
import pytest
from pyspark.sql import functions as F

from sprintframe import measures
from sprintframe.bench import workloads
from sprintframe.catalogue import Tables
from sprintframe.plans import methods, queries


def test_published_shares():
    by = {(m, p): mx for m, p, _, mx, _ in measures.PUBLISHED_PHASES}
    assert (by[120, "partitioning"] + by[120, "record_shuffle"]) / by[120, "total"] == pytest.approx(0.63, abs=0.005)
    assert (by[240, "partitioning"] + by[240, "record_shuffle"]) / by[240, "total"] == pytest.approx(0.77, abs=0.01)


def test_published_increase(spark):
    phases = spark.createDataFrame(measures.PUBLISHED_PHASES, "servers int, phase string, mean_us double, max_us double, r double")
    assert measures.increase_share(phases, 120, 240, ["pivot_shuffle", "record_shuffle"]).first().share == pytest.approx(0.856, abs=0.001)


def test_simulation_matches_published(spark):
    got = {(r.p, r.dist, r.rule): (r.p50, r.p90) for r in workloads.splitter_balance(spark, runs=100).collect()}
    for p, dist, rule, p50, p90 in measures.PUBLISHED_EXCESS:
        a, b = (100 * x for x in got[p, dist, rule])
        tol = 1.0 if rule == "weighted" else 1.5 if p >= 240 else 5.0
        assert a == pytest.approx(p50, abs=tol) and b == pytest.approx(p90, abs=tol + 1), (p, dist, rule)
    for p in (120, 240, 360, 480, 600):
        for dist in ("uniform", "bell"):
            assert got[p, dist, "weighted"][0] < got[p, dist, "counted"][0]


def test_first_and_last_bucket_of_counted_rule():
    rng = np.random.default_rng(0)
    keys = np.sort(rng.random((40, 2000)), axis=1)
    assert workloads.balance_of(keys, 40, "counted") > 2 * workloads.balance_of(keys, 40, "weighted")


def test_balance_of_unequal_servers():
    rng = np.random.default_rng(1)
    keys = np.sort(rng.random((30, 500)), axis=1)
    for rule in ("counted", "weighted"):
        assert workloads.balance_of([keys[:10], keys[10:]], 30, rule) == workloads.balance_of(keys, 30, rule)
        assert 0 < workloads.balance_of([np.sort(rng.random((10, 501)), axis=1), keys[10:]], 120, rule) < 0.5


def test_runs_over_a_table_take_every_row(spark):
    ids = spark.range(0, 30_000, 3).select(F.col("id").alias("rid"))
    for runs, whole in ((7, 1), (40, 4)):
        got = workloads.table_runs(ids, 10, 100, [20, 40], runs).collect()
        one = {r.run: r.n for r in got if (r.dist, r.rule, r.p) == ("bell", "weighted", 40)}
        # ten blocks: each row is in as many runs as its block
        assert sorted(one) == list(range(max(runs, 10))) and sum(one.values()) == whole * 10_000
        assert len(got) == 8 * len(one) and all(0 <= r.excess < 1 for r in got)
    assert len({r.excess for r in got if (r.dist, r.rule, r.p) == ("uniform", "counted", 20)}) > 10


def test_runs_over_a_table_match_published(spark):
    ids = spark.range(0, 840_000).select(F.col("id").alias("rid"))
    got = {(r.p, r.dist, r.rule): (r.p50, r.p90) for r in measures.excess_quantiles(workloads.table_runs(ids, runs=100), ["dist", "rule", "p"]).collect()}
    for p, dist, rule, p50, p90 in measures.PUBLISHED_EXCESS:
        a, b = (100 * x for x in got[p, dist, rule])
        tol = 1.0 if rule == "weighted" else 1.5 if p >= 240 else 5.0
        assert a == pytest.approx(p50, abs=tol) and b == pytest.approx(p90, abs=tol + 1), (p, dist, rule)


def test_message_sizes(spark):
    df = spark.createDataFrame([(120, 960_000.0), (240, 1_920_000.0)], "m int, n double")
    got = [r.b for r in df.select(measures.message_size(F.col("n"), F.col("m")).alias("b")).collect()]
    assert got == [pytest.approx(6667, abs=1), pytest.approx(3333, abs=1)]


def exchanges(df):
    df.collect()
    text = df._jdf.queryExecution().executedPlan().toString()
    return text.split("+- == Initial Plan ==")[0].count("Exchange hash") + text.split("+- == Initial Plan ==")[0].count("Exchange Range")


def test_plans_of_the_three_queries(spark, data):
    t = Tables(spark, data)
    top = queries.topk_frequency(t.events, F.col("user_id"))
    assert "TakeOrderedAndProject" in top._jdf.queryExecution().executedPlan().toString()
    given, langs = (x.persist() for x in methods.q3_inputs(spark, data))
    given.count(), langs.count()
    assert exchanges(queries.nested_join_top(given, langs)) == 3
    given.unpersist(), langs.unpersist()


def test_filter_reaches_the_scan(spark, data):
    from sprintframe import registry

    plan = registry.queries()["scan_parquet_filter"](spark, data)._jdf.queryExecution().executedPlan().toString()
    assert "PushedFilters: [IsNotNull(o_totalprice), GreaterThan(o_totalprice" in plan
    assert "o_orderdate" not in plan


def test_floor_and_extrapolation(spark):
    best = spark.createDataFrame([("s", 1.0, 100, 10), ("s", 2.0, 900, 20), ("s", 4.0, 2000, 40)], "workload string, budget double, records long, servers int")
    assert measures.floor_budget(best).first().budget == 2.0
    assert measures.extrapolate(best, 8.0).first().servers == 80


def test_grouped_total_of_nothing(spark):
    df = spark.createDataFrame([], "k string, v long")
    for plan in ("spark", "tree"):
        assert queries.grouped_total(df, "k", F.col("v"), plan).count() == 0
    for plan in ("hash", "gather_all", "range"):
        assert queries.topk_frequency(df, F.col("k"), plan=plan).count() == 0


def test_experiments_take_the_whole_table(spark, data):
    """The last size of every sweep is all of orders, and the budgets keep a row where nothing fits."""
    n = Tables(spark, data).orders.count()
    got = workloads.sort_budget(spark, data, [4], [0.5, 1.0], 1, [1.0, 1e9]).collect()
    assert {(r.budget, r.records) for r in got} == {(1.0, None), (1e9, n // 4 * 4)}
    eff = {r.variant: r for r in workloads.efficiency(spark, data, [4], 1).collect()}
    assert set(eff) == {"two_level", "central", "local_only", "platform", "ideal"} and all(r.rows_per_server == n // 4 for r in eff.values())
    assert eff["local_only"].share == 1 and eff["ideal"].share < 1


def test_generated_budgets_pass_every_budget(spark):
    got = {(r.workload, r.budget): r.records for r in workloads.generated_budgets(spark, {"sort": 1000, "q1": 1000, "q2": 1000, "q3": 1000}, 4, [1.0, 3e5]).collect()}
    assert len(got) == 8 and all(v is None for (_, b), v in got.items() if b == 1.0)


def test_two_levels_pay_beyond_some_servers(spark):
    gain = {r.servers: r.speedup for r in workloads.modelled_partitioning(spark, [20, 60, 120, 200, 280]).collect()}
    assert gain[200] > 5 and [gain[m] for m in sorted(gain)] == sorted(gain.values())


def test_salted_join_equals_the_plain_one(spark):
    given = spark.createDataFrame([([1, 2, 2], ("a",)), ([1], ("b",)), ([1, 3], (None,)), ([], ("c",))], "repo_ids array<long>, author struct<name:string>")
    langs = spark.createDataFrame([(1, [("x", 5), ("y", 1)]), (2, [("x", 7)]), (4, [("z", 9)])], "repo_id long, langs array<struct<name:string,bytes:long>>")
    plans = [sorted(queries.nested_join_top(given, langs, plan=p, servers=3).collect(), key=repr) for p in ("hash", "salted", "preagg", "range")]
    assert plans[0] and all(p == plans[0] for p in plans)


def test_tuned_broadcast_is_no_slower_than_a_binary_one():
    """Each server is served once, by a server that holds the item, and the last arrival is the earliest any order gives for small clusters."""
    from itertools import product

    from sprintframe.comm import collective

    def arrival(parents, latency, cost):
        ready, sends = {0: 0.0}, {}
        for d, s in enumerate(parents, 1):
            start = max(ready[s], sends.get(s, 0.0))
            sends[s] = start + cost
            ready[d] = start + cost + latency
        return max(ready.values())

    for m, (latency, cost) in product((2, 3, 5, 6), ((2.5, 0.625), (1.0, 1.0), (0.1, 2.0))):
        tree = collective.tuned_tree(m, latency, cost)
        assert [d for _, _, d in tree] == list(range(1, m))
        own = arrival([s for _, s, _ in tree], latency, cost)
        least = min(arrival(p, latency, cost) for p in product(*[range(d) for d in range(1, m)]))
        assert own == pytest.approx(least)


def test_rate_stream_is_endless(spark):
    from sprintframe.sources import tables

    s = tables.rate_stream(spark, 5, 4)
    assert s.isStreaming and s.columns == ["key", "rid", "home"]


def test_presets_are_complete():
    from sprintframe.session import PRESETS

    assert set(PRESETS) == {"test", "bench", "large"} and all(isinstance(v, str) for p in PRESETS.values() for v in p.values())
