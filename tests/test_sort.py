"""Sorting and partitioning by hand-sized cases, edge cases and random plans."""

import random

import pytest
from pyspark.sql import functions as F

from sprintframe import measures
from sprintframe.sort import baselines, exchange, partition, sampling, splitters, splittersort, topology
from sprintframe.sort.partition import PartitionPlan

RECORDS = "key long, rid long, home int"


def frame(spark, keys, homes):
    return spark.createDataFrame([(k, i, h) for i, (k, h) in enumerate(zip(keys, homes, strict=True))], RECORDS)


def check_sorted(df, servers, rows):
    out = splittersort.positions(df).collect()
    assert sorted(r.pos for r in out) == list(range(len(rows)))
    got = [(r.key, r.rid) for r in sorted(out, key=lambda r: r.pos)]
    low = lambda x: (x[0] is not None, x[0] if x[0] is not None else 0, x[1])
    assert got == sorted(rows, key=low)
    assert all(0 <= r.bucket < servers for r in out)
    by = sorted(out, key=lambda r: r.pos)
    assert [r.bucket for r in by] == sorted(r.bucket for r in out)


def test_counted_rule_by_hand(spark):
    """Three servers with ranges of their own, 1..12: pivots 2 3 4, 6 7 8, 10 11 12; splitters 4 and 8."""
    df = frame(spark, range(1, 13), [i // 4 for i in range(12)])
    plan = PartitionPlan(rule="counted", levels=1)
    assert [r.key for r in plan.splitters(df, 3).orderBy("idx").collect()] == [4, 8]
    assert {r.bucket: r.n for r in measures.bucket_counts(splittersort.bucketed(df, 3, plan), 3).collect()} == {0: 3, 1: 4, 2: 5}


def test_half_group_bias(spark):
    rng = random.Random(5)
    df = spark.createDataFrame([(rng.randrange(10**9), i, i % 16) for i in range(4000)], RECORDS)
    n = {r.bucket: r.n for r in measures.bucket_counts(splittersort.bucketed(df, 16, PartitionPlan(rule="counted", levels=1)), 16).collect()}
    assert n[0] > 250 > n[15]


@pytest.mark.parametrize("rule", ["counted", "weighted"])
@pytest.mark.parametrize("seed", range(4))
def test_levels_agree(spark, rule, seed):
    rng = random.Random(seed)
    m, r, s = rng.randint(3, 20), rng.randint(2, 5), rng.choice([1, 2])
    n = rng.randint(m, 400)
    df = frame(spark, [rng.randint(0, 200) for _ in range(n)], [rng.randrange(m) for _ in range(n)])
    pivots = PartitionPlan(rule=rule, oversample=s).pivots(df, m).persist()
    flat = sorted(map(tuple, partition.flat(pivots, m, rule).collect()))
    assert splitters.picked_centrally(pivots, m, rule) == [(k, i) for _, k, i in flat]
    for levels in (2, 3, "auto"):
        assert sorted(map(tuple, partition.hierarchical(pivots, m, r, levels, rule).collect())) == flat
    pivots.unpersist()


@pytest.mark.parametrize(
    "keys,homes,servers",
    [
        ([], [], 4),
        ([5], [0], 4),
        ([7] * 40, [i % 4 for i in range(40)], 4),
        (list(range(50)), [0] * 50, 4),
        ([None, 3, None, 1, 2, 9, 9, 4], [0, 1, 2, 3, 0, 1, 2, 3], 4),
        (list(range(30)), [i % 3 for i in range(30)], 1),
        ([3, 1, 2], [0, 1, 2], 9),
    ],
)
def test_edges(spark, keys, homes, servers):
    rows = [(k, i) for i, k in enumerate(keys)]
    check_sorted(splittersort.bucketed(frame(spark, keys, homes), servers, PartitionPlan(factor=2)), servers, rows)


def test_bound_of_counted_rule(spark):
    rng = random.Random(1)
    keys = rng.sample(range(10**6), 960)
    df = frame(spark, keys, [i % 8 for i in range(960)])
    for s in (1, 2, 4):
        counts = measures.bucket_counts(splittersort.bucketed(df, 8, PartitionPlan(rule="counted", levels=1, oversample=s)), 8)
        assert measures.bound_ok(counts, s, 8).first().ok


def test_assign_methods_and_ties(spark):
    df = frame(spark, [1, 2, 2, 2, 3, None], [0, 0, 1, 1, 0, 1])
    cuts = [(2, 2), (3, 0)]
    for ties, want in (("split", [0, 0, 1, 1, 2, 0]), ("keep_together", [0, 1, 1, 1, 2, 0])):
        for how in ("tree", "array", "search", "runs"):
            got = {r.rid: r.bucket for r in splitters.assign(df, cuts, how, ties).collect()}
            assert [got[i] for i in range(6)] == want, (how, ties)


def test_placements_take_per_home_pivots(spark):
    df = frame(spark, range(23), [i % 3 for i in range(23)])
    for placement in ("group_end", "group_start", "group_mid"):
        for p in (1, 4, 10):
            n = {r.home: r["count"] for r in sampling.regular_pivots(df, p, placement).groupBy("home").count().collect()}
            assert n == {0: p, 1: p, 2: p}


def test_row_weights_suit_uneven_homes(spark):
    rng = random.Random(3)
    big, small = [(rng.random() * 0.5, 0) for _ in range(900)], [(0.5 + rng.random() * 0.5, 1 + i % 3) for i in range(300)]
    rows = [(int(k * 10**9), i, h) for i, (k, h) in enumerate(big + small)]
    df = spark.createDataFrame(rows, RECORDS)
    ex = {w: measures.excess(measures.bucket_counts(splittersort.bucketed(df, 4, PartitionPlan(levels=1, per_home=64, weights=w)), 4)).first().excess for w in ("half", "rows")}
    assert ex["rows"] < 0.1 < ex["half"]


def test_plan_checks():
    for bad in ({"rule": "x"}, {"oversample": 0}, {"factor": 1}, {"levels": 0}, {"endpoints": "none"}):
        with pytest.raises(ValueError):
            PartitionPlan(**bad)


def test_mesh_equals_direct(spark):
    df = spark.range(500).select(F.expr("cast(id % 10 as int)").alias("bucket"), "id")
    mesh = exchange.mesh(df, 10)
    assert mesh.where(F.spark_partition_id() != F.col("bucket")).count() == 0 and mesh.count() == 500
    assert mesh._jdf.queryExecution().executedPlan().toString().count("Exchange") >= 2


def test_sort_moves_records_once(spark):
    df = frame(spark, range(100), [i % 4 for i in range(100)])
    cuts = splittersort.boundaries(df, 4, PartitionPlan(factor=2))
    plan = exchange.by_bucket(splitters.assign(df, cuts), 4).sortWithinPartitions("bucket", "key", "rid")
    assert plan._jdf.queryExecution().executedPlan().toString().count("Exchange") == 1


def plan_of(df):
    """The plan as it is before adaptive execution changes it."""
    return df._jdf.queryExecution().executedPlan().toString()


def test_positions_move_records_once(spark, data):
    """One exchange by bucket; the count of buckets moves counts only."""
    from sprintframe.plans import methods

    df = methods.orders(spark, data).persist()
    for mode in ("together", "keys_then_values"):
        plan = plan_of(splittersort.sorted_positions(df, 16, PartitionPlan(factor=4), mode=mode))
        assert plan.count("REPARTITION_BY") == 1, mode
    df.unpersist()


def test_pivots_alone_meet_in_one_task(spark):
    """The sort of all records is not dragged into the coordinator's task."""
    df = frame(spark, range(100), [i % 4 for i in range(100)])
    plan = plan_of(PartitionPlan(levels=1).splitters(df, 4))
    assert "Coalesce 1" not in plan and "hashpartitioning(home" in plan


@pytest.mark.parametrize("nulls", [False, True])
def test_rearrangement_merges_runs(spark, nulls):
    rng = random.Random(4)
    keys = [None if nulls and rng.random() < 0.1 else rng.randrange(50) for _ in range(25_000)]
    df = frame(spark, keys, [i % 4 for i in range(len(keys))])
    rows = [(k, i) for i, k in enumerate(keys)]
    for presort in (False, True):
        out = splittersort.sort(df, 4, PartitionPlan(), presort=presort, mode="keys_then_values").withColumn("at", F.monotonically_increasing_id()).collect()
        low = lambda x: (x[0] is not None, x[0] or 0, x[1])
        assert [(r.key, r.rid) for r in sorted(out, key=lambda r: r.at)] == sorted(rows, key=low)
    check_sorted_places(splittersort.sorted_positions(df, 4, mode="keys_then_values"), rows, low)


def check_sorted_places(df, rows, low):
    assert [(r.key, r.rid) for r in sorted(df.collect(), key=lambda r: r.pos)] == sorted(rows, key=low)


def test_limits_change_plans_not_splitters(spark, monkeypatch):
    """Pivots on the driver or in Spark, buckets by a tree or by bisection: the same records in the same buckets."""
    rng = random.Random(10)
    df = frame(spark, [rng.randrange(300) for _ in range(400)], [i % 6 for i in range(400)])
    plans = (PartitionPlan(levels=1), PartitionPlan(factor=2), splittersort.DEFAULT)
    put = lambda: [sorted(map(tuple, splittersort.bucketed(df, 6, p).select("rid", "bucket").collect())) for p in plans]
    within = put()
    monkeypatch.setattr(partition, "CENTRAL_LIMIT", 0)
    monkeypatch.setattr(splittersort, "TREE_LIMIT", 0)
    assert put() == within


def test_merge_sort_moves_records_once_a_pass(spark):
    rng = random.Random(6)
    df = frame(spark, [rng.randrange(1000) for _ in range(500)], [i % 8 for i in range(500)])
    out = baselines.merge_sort(df, 8, 2).withColumn("at", F.monotonically_increasing_id()).collect()
    assert [(r.key, r.rid) for r in sorted(out, key=lambda r: r.at)] == sorted((r.key, r.rid) for r in out) and len(out) == 500


def refined(keys, servers, tol, probes):
    """Rounds of refinement over a sorted list, one splitter's bracket at a time: candidates and largest deviation of each round."""
    import bisect

    n, want = len(keys), [i * len(keys) / servers for i in range(1, servers)]
    brackets, best, log = [[keys[0], keys[-1] + 1] for _ in want], [w for w in want], []
    for step in range(40):
        each = 2**step if probes == "growing" else probes
        ask = set()
        for a, b in brackets:
            ask |= {a + (b - a) * j // (each + 1) for j in range(1, each + 1)}
        ranks = {c: bisect.bisect_left(keys, c) for c in sorted(ask)}
        for i, w in enumerate(want):
            best[i] = min(best[i], min(abs(r - w) for r in ranks.values()))
            low = max([brackets[i][0], *(c for c, r in ranks.items() if r <= w)])
            high = min([brackets[i][1], *(c for c, r in ranks.items() if r > w)])
            brackets[i] = [low, max(high, low + 1)]
        log.append((len(ask), max(best) / (n / servers)))
        if log[-1][1] <= tol:
            return log
    return log


@pytest.mark.parametrize("probes", [1, 3, "growing"])
def test_histogram_rounds_equal_a_plain_refinement(spark, probes):
    rng = random.Random(12)
    keys = sorted(rng.randrange(1 << 30) for _ in range(3000))
    df = spark.createDataFrame([(k,) for k in keys], "key long")
    for servers in (8, 100):
        _, log = baselines.histogram_splitters(df, "key", servers, 0.1, probes=probes)
        want = refined(keys, servers, 0.1, probes)
        assert [(x["probes"], pytest.approx(x["max_dev"])) for x in log] == [(a, pytest.approx(b)) for a, b in want]


def test_histogram_probes(spark):
    rng = random.Random(2)
    df = spark.createDataFrame([(rng.randint(0, 10**6),) for _ in range(2000)], "key long")
    rounds = {}
    for q in (1, 7, "growing"):
        cuts, log = baselines.histogram_splitters(df, "key", 8, 0.05, probes=q)
        assert cuts == sorted(cuts) and log[-1]["max_dev"] <= 0.05
        rounds[q] = len(log)
    assert rounds[7] < rounds[1] and rounds["growing"] <= rounds[1]


def test_topology():
    assert [topology.levels(m, 10) for m in (1, 10, 11, 100, 101, 1000)] == [1, 1, 2, 2, 3, 3]


def test_ranks_of_ranges_are_sums_of_local_ranks(spark):
    rng = random.Random(8)
    df = frame(spark, [rng.randrange(500) for _ in range(300)], [i % 12 for i in range(300)])
    pivots = PartitionPlan().pivots(df, 12)
    sent = partition.dealt(pivots, partition.flat(partition.level_pivots(pivots, 4, 12, "weighted"), 3), 4)
    ranks = partition.local_ranks(sent)
    want = {r.to_sorter: (r["rank"], r.n_rank) for r in partition.global_ranks(ranks).collect()}
    got = {r.dest: r["rank"] for r in partition.range_ranks(sent, "weighted").collect()}
    assert got == {k: v[0] for k, v in want.items()}
    assert {r.dest: r["rank"] for r in partition.range_ranks(sent, "counted").collect()} == {k: v[1] for k, v in want.items()}
    # and both count the smaller pivots
    rows = sent.collect()
    assert got == {d: sum(r.w2 for r in rows if r.dest < d) for d in got}
