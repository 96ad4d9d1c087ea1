import importlib
import re
from collections import Counter

import duckdb
import pytest

from zonering import queries as q

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


@pytest.fixture(scope="module")
def con(sf):
    c = duckdb.connect()
    for t in TABLES:
        c.execute(f"CREATE VIEW {t} AS SELECT * FROM '{sf}/{t}.parquet'")
    return c


@pytest.mark.parametrize("name", sorted(q.SQL))
def test_equals_sql(spark, con, sf, name):
    df = q.QUERIES[name](spark, sf)
    columns = sorted(df.columns)
    got = Counter(tuple(r[c] for c in columns) for r in df.collect())
    cursor = con.execute(q.SQL[name])
    names = [d[0] for d in cursor.description]
    assert sorted(names) == columns
    want = Counter(tuple(r[names.index(c)] for c in columns) for r in cursor.fetchall())
    assert got == want


@pytest.mark.parametrize("name", sorted(set(q.QUERIES) - set(q.SQL)))
def test_runs(spark, sf, name):
    assert q.QUERIES[name](spark, sf).count() > 0


def test_entry_when_the_other_folders_do_not_import(monkeypatch):
    """A package that they need may be missing, not only they themselves."""
    import builtins
    import sys

    real = builtins.__import__

    def broken(name, globals=None, locals=None, fromlist=(), level=0):
        if name in ("zonering.llm", "corpus_pipeline"):
            raise ImportError("cannot import name 'xxh64' from 'xxhash'")
        return real(name, globals, locals, fromlist, level)

    monkeypatch.setattr(builtins, "__import__", broken)
    monkeypatch.delitem(sys.modules, "__spark_entry__", raising=False)
    entry = importlib.import_module("__spark_entry__")
    assert set(entry.queries()) == set(q.QUERIES) and set(entry.oracle_sql()) == set(q.SQL)
    monkeypatch.delitem(sys.modules, "__spark_entry__", raising=False)


def test_entry_without_the_other_folders(spark):
    entry = importlib.import_module("__spark_entry__")
    assert set(q.QUERIES) <= set(entry.queries()) and set(q.SQL) <= set(entry.oracle_sql())
    assert entry.entry(spark).count() > 0


def test_plans_stay_native(spark, sf):
    for name in ("lookup_regions", "region_box", "region_box_batch_32", "xmatch_box", "query_plans", "tree_budget_events"):
        plan = q.QUERIES[name](spark, sf)._jdf.queryExecution().executedPlan().toString()
        assert "Python" not in plan and "Cartesian" not in plan and "NestedLoop" not in plan, name


def test_batches_read_the_store(spark, sf):
    """Only partitions of regions that the batch meets; no lookup, no shuffle of rows to queries."""
    plan = q.QUERIES["region_box_batch_32"](spark, sf)._jdf.queryExecution().executedPlan().toString()
    assert re.search(r"PartitionFilters: \[[^\]]*region_id", plan) and "SortMergeJoin" not in plan and plan.count("BroadcastHashJoin") == 1


def test_large_batches_are_cut_in_pieces(spark, sf):
    from zonering.operators.regionquery import region_query_batch
    from zonering.queries.context import boxes, store, tree

    args = (store(spark, sf, "events"), tree(spark, sf, "events"), boxes(spark, sf, 32, 5))
    few, many = ({(r.query_id, r.event_id) for r in region_query_batch(*args, max_hits=n).collect()} for n in (100_000, 0))
    assert few == many and few


def test_median_and_curve_invariants(spark, sf):
    one = {r.curve: r.mean_runs for r in q.QUERIES["compare_curves"](spark, sf).collect()}
    assert one["z"] < one["random-1"] and one["hilbert"] <= one["random-1"]
    hot, traded = (q.QUERIES[n](spark, sf).agg({"load": "max"}).first()[0] for n in ("hotspot_load", "hotspot_traded"))
    assert traded <= hot


FROM_THE_TABLE = {"compare_query_midpoint", "coordinator_policies", "depth_profile", "dispatch_dedup", "op_fn_interleave", "op_set_except", "op_set_intersect", "op_set_union", "op_udtf_descend", "peer_state"}


def test_answers_come_from_the_table_as_it_is(spark, tmp_path):
    """Not from a tree that the session kept of rows that are no longer there."""
    from zonering.queries.context import tree

    c = duckdb.connect()
    write = lambda where: c.execute(f"COPY (SELECT * FROM '/root/testdata/sf0.001/events.parquet' WHERE {where}) TO '{tmp_path}/events.parquet' (FORMAT parquet)")
    write("event_id % 2 = 0")
    tree(spark, str(tmp_path), "events")
    write("value < 45")
    c.execute(f"CREATE VIEW events AS SELECT * FROM '{tmp_path}/events.parquet'")
    for name in FROM_THE_TABLE:
        df = q.QUERIES[name](spark, str(tmp_path))
        columns = sorted(df.columns)
        cursor = c.execute(q.SQL[name])
        names = [d[0] for d in cursor.description]
        want = Counter(tuple(r[names.index(x)] for x in columns) for r in cursor.fetchall())
        assert Counter(tuple(r[x] for x in columns) for r in df.collect()) == want, name


RINGS = ["op_fn_ring", "op_win_lag_ring"]


def test_rings_of_users_read_their_table(spark, sf):
    for name in RINGS:
        assert [f.rsplit("/", 1)[-1] for f in q.QUERIES[name](spark, sf).inputFiles()] == ["events.parquet"], name
