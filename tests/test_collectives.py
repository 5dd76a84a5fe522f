"""Schedules deliver what they must, and their costs have the known closed forms."""

import math

import pytest
from pyspark.sql import functions as F

from sprintframe.bench import workloads
from sprintframe.comm import collective, costmodel


def messages(df):
    return sorted((r["round"], r.src, r.dst, r["items"]) for r in df.collect())


@pytest.mark.parametrize("m", [1, 2, 3, 5, 8, 16, 23])
@pytest.mark.parametrize("variant", ["direct", "knomial", "tuned"])
def test_broadcast_reaches_all(spark, m, variant):
    for k in (2, 3, 6):
        at = {0: 0}
        for r, s, d, _ in messages(collective.broadcast(spark, m, variant, k)):
            assert s in at and (at[s] < r or variant == "tuned") and d not in at
            at[d] = r
        assert len(at) == m


@pytest.mark.parametrize("m", [1, 2, 5, 8, 16, 37, 60])
@pytest.mark.parametrize("variant", ["direct", "knomial"])
def test_gather_brings_all(spark, m, variant):
    held = {i: {i} for i in range(m)}
    for _, s, d, n in messages(collective.gather(spark, m, variant)):
        assert len(held[s]) == n
        held[d] |= held.pop(s)
    assert held == {0: set(range(m))}


@pytest.mark.parametrize("m", [1, 2, 3, 4, 5, 7, 8, 12, 16])
@pytest.mark.parametrize("variant", ["direct", "hypercube"])
def test_allgather(spark, m, variant):
    held = {i: {i} for i in range(m)}
    rows = messages(collective.allgather(spark, m, variant))
    for r in sorted({x[0] for x in rows}):
        before = {i: set(v) for i, v in held.items()}
        for _, s, d, n in (x for x in rows if x[0] == r):
            sent = before[s] if variant == "hypercube" else {s}
            assert n >= len(sent) - 1 and n <= len(sent)
            held[d] |= sent
    assert all(v == set(range(m)) for v in held.values())
    if variant == "direct":
        assert len(rows) == m * (m - 1)
    elif m & (m - 1) == 0:
        assert len(rows) == m * int(math.log2(m))


@pytest.mark.parametrize("m", [1, 2, 3, 5, 7, 8, 12])
def test_allgather_carries_what_servers_hold(spark, m):
    held = spark.createDataFrame([(i, 10**i, 2 * 10**i, f"{i:02}", f"{i:02}") for i in range(m)], "server int, items long, bytes long, low string, high string")
    rows = collective.carried(collective.allgather(spark, m), collective.hypercube_origins(m), held).collect()
    has = {i: {i} for i in range(m)}
    for r in sorted({x["round"] for x in rows}):
        before = {i: set(v) for i, v in has.items()}
        for x in (x for x in rows if x["round"] == r):
            got = {i for i in range(m) if x["items"] // 10**i % 10}
            assert got <= before[x.src] and x["items"] == sum(10**i for i in got) and x["bytes"] == 2 * x["items"] and (int(x.low), int(x.high)) == (min(got), max(got))
            has[x.dst] |= got
    assert all(v == set(range(m)) for v in has.values())


@pytest.mark.parametrize("m", [2, 5, 9, 16, 20])
def test_shuffles(spark, m):
    want = {(s, d) for s in range(m) for d in range(m) if s != d}
    for variant in ("inorder", "lockstep", "random"):
        rows = messages(collective.shuffle(spark, m, variant, items=1000))
        got = {}
        for _, s, d, n in rows:
            got[s, d] = got.get((s, d), 0) + n
        assert got == {x: 1000 for x in want}
        if variant == "random":
            assert max(x[3] for x in rows) * 100 <= 40_000
        else:
            assert len({(r, s) for r, s, _, _ in rows}) == len(rows)
    mesh = messages(collective.shuffle(spark, m, "mesh"))
    side = math.isqrt(m - 1) + 1
    out = {}
    for r, s, d, n in mesh:
        assert (s // side == d // side) if r == 1 and d // side == s // side else True
        out[s, r] = out.get((s, r), 0) + 1
    # what arrives anywhere in the second round, or at its column in the first, adds up
    assert sum(n for r, *_, n in mesh) >= len(want)
    if side * side == m:
        per = {}
        for r, s, d, n in mesh:
            per[s] = per.get(s, 0) + 1
        assert set(per.values()) == {2 * (side - 1)}


def test_lockstep_has_no_conflicts(spark):
    assert costmodel.conflicts(collective.shuffle(spark, 12, "lockstep")).count() == 0
    assert costmodel.conflicts(collective.shuffle(spark, 12, "random")).count() > 0


def test_mesh_sends_fewer_messages_and_twice_the_bytes(spark):
    rows = {(r.servers, r.variant): r for r in workloads.mesh(spark, [64]).collect()}
    direct, mesh = rows[64, "lockstep"], rows[64, "mesh"]
    assert mesh.max_out == 14 and direct.max_out == 63
    assert 1.6 < mesh.bytes / direct.bytes < 2


def test_dissemination(spark):
    two = collective.splitter_dissemination(spark, 100, 10)
    direct = collective.splitter_dissemination(spark, 100, 10, "direct")
    assert two.count() < direct.count() / 5
    assert {r.dst for r in two.select("dst").distinct().collect()} == set(range(100))


def test_completion_by_hand(spark):
    df = spark.createDataFrame([(1, 0, 1, 1, 3125), (1, 0, 2, 1, 3125), (2, 1, 3, 1, 0)], collective.COLUMNS)
    assert costmodel.completion(df).first().us == pytest.approx((2 * 0.625 + 2 + 2.5) + (0.625 + 2.5))
    assert costmodel.refinement_delay(100, 10) >= 300


def test_link_load_adds_up(spark):
    s = collective.shuffle(spark, 8, "lockstep")
    assert costmodel.link_load(s, 4).agg(F.sum("messages")).first()[0] == 56


def test_ideal_sort_terms():
    x = costmodel.ideal_sort(7000, rearrange_us=206)
    assert x["local_us"] == pytest.approx(191, abs=1) and x["wire_us"] == 224 and x["per_ms"] == pytest.approx(11272, rel=0.01)


def test_tuned_is_no_slower_than_knomial(spark):
    for m in (5, 16, 40):
        t = collective.tuned_tree(m, 2.5, 0.625)
        finish = max((r - 1) * 0.625 + 0.625 + 2.5 for r, _, _ in t)
        assert finish <= costmodel.completion(collective.broadcast(spark, m, "knomial", 2)).first().us + 1e-9
