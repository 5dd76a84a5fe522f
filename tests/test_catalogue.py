"""Every query with a SQL twin gives the same rows as DuckDB."""

import datetime

import pandas as pd
import pytest

from sprintframe import registry
from sprintframe.comm import collective

from .oracle import connect, same

QUERIES, SQL = registry.queries(), registry.oracle_sql()


@pytest.fixture(scope="module")
def con(data):
    return connect(data)


@pytest.mark.parametrize("name", sorted(SQL))
def test_same_as_sql(spark, data, con, name):
    same(QUERIES[name](spark, data), SQL[name], con)


@pytest.mark.parametrize("name", ["histogram_rounds", "bcast_tuned"])
def test_runs(spark, data, name):
    assert QUERIES[name](spark, data).count() > 0


def test_names_are_distinct():
    assert len(QUERIES) == sum(len(c.queries) for c in registry.CATALOGUES)


@pytest.fixture(scope="module")
def odd(spark, tmp_path_factory):
    """Events around midnight by fractions of a second, and orders whose measure ties."""
    where = str(tmp_path_factory.mktemp("odd"))
    days = [datetime.datetime(2024, 1, d) for d in (2, 3)]
    steps = (-600_000, -500_000, -499_999, 0, 499_999, 500_000)
    rows = [(day + datetime.timedelta(microseconds=us), kind) for day in days for us in steps for kind in ("click", "view")]
    rows += [(datetime.datetime(2024, 1, 3, 0, 59, 59, 600_000), "view"), (datetime.datetime(2024, 1, 5, 0, 59, 59, 600_000), "click")]
    events = pd.DataFrame({"event_id": range(len(rows)), "ts": [r[0] for r in rows], "user_id": 1, "event_type": [r[1] for r in rows], "value": 1.5, "props": "{}"})
    events.astype({"ts": "datetime64[us]"}).to_parquet(f"{where}/events.parquet", index=False)
    pd.DataFrame({"o_orderkey": [5, 100_008, 200_011, 6, 100_009], "o_custkey": [1, 1, 1, 2, 3]}).to_parquet(f"{where}/orders.parquet", index=False)
    return where


@pytest.mark.parametrize("name", ["agg_cube", "agg_grouping_sets", "agg_min_by_max_by", "agg_rollup", "stream_late_drop", "stream_sliding", "stream_tumbling"])
def test_same_as_sql_on_odd_rows(spark, odd, name):
    same(QUERIES[name](spark, odd), SQL[name], connect(odd))


@pytest.fixture(scope="module")
def no_events(data, tmp_path_factory):
    """Events of no rows."""
    where = str(tmp_path_factory.mktemp("none"))
    pd.read_parquet(f"{data}/events.parquet").iloc[:0].astype({"ts": "datetime64[us]"}).to_parquet(f"{where}/events.parquet", index=False)
    return where


@pytest.mark.parametrize("name", ["agg_cube", "agg_grouping_sets", "agg_rollup"])
def test_same_as_sql_on_no_rows(spark, no_events, name):
    same(QUERIES[name](spark, no_events), SQL[name], connect(no_events))


#: a table that Spark must read for each of these
READ = {
    "allgather_direct": "orders",
    "allgather_hypercube": "orders",
    "balance_table7": "orders",
    "bcast_direct": "orders",
    "budget_best": "lineitem",
    "capacity_limits": "orders",
    "cluster_shapes": "orders",
    "bcast_knomial": "orders",
    "bcast_tuned": "orders",
    "dissemination_direct": "orders",
    "dissemination_two_step": "orders",
}


@pytest.mark.parametrize("name", sorted(READ))
def test_reads_its_table(spark, data, name):
    assert f"{READ[name]}.parquet" in {f.rsplit("/", 1)[-1] for f in QUERIES[name](spark, data).inputFiles()}


@pytest.fixture(scope="module")
def few(spark, tmp_path_factory):
    """Orders whose keys leave servers without rows."""
    where = str(tmp_path_factory.mktemp("few"))
    day = datetime.datetime(2024, 1, 1)
    pd.DataFrame({"o_orderkey": [1, 2, 6, 9, 17, 22, 38], "o_custkey": [1, 20, 3, 1, 5, 7, 700], "o_orderstatus": list("OFPOFPO"), "o_totalprice": 1.5, "o_orderdate": [day] * 7, "o_orderpriority": ["1-URGENT", "2-HIGH", "ü"] * 2 + ["5-LOW"]}).astype({"o_orderdate": "datetime64[us]"}).to_parquet(f"{where}/orders.parquet", index=False)
    return where


@pytest.mark.parametrize("name", ["bench_mesh", *sorted(n for n in READ if n in SQL and READ[n] == "orders")])
def test_same_as_sql_on_few_orders(spark, few, name):
    same(QUERIES[name](spark, few), SQL[name], connect(few))


def test_tuned_broadcast_suits_the_records_of_the_root(spark, data):
    rows = [r for r in QUERIES["bcast_tuned"](spark, data).collect() if r.servers == 16]
    assert sorted(r.dst for r in rows) == list(range(1, 16))
    held = spark.read.parquet(f"{data}/orders.parquet").where("o_orderkey % 16 = 0").count()
    assert {r["items"] for r in rows} == {held}
    cost = 0.625 + rows[0].bytes / 3125

    def finish(tree):
        free = {0: 0.0}
        for _, s, d in tree:
            free[s] += cost
            free[d] = free[s] + 2.5
        return max(free.values())

    assert finish(sorted((r["round"], r.src, r.dst) for r in rows)) <= finish(collective.tuned_tree(16, 2.5, 0.625))
