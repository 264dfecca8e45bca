"""The traces of item lists come from the given tables, not from inline rows."""

import itertools

import duckdb
import pytest

from latticework.plans import workloads

WANT = {"toy": "lineitem", "ten": "orders"}


def brute(lists, items):
    """The trace by definition: keys differ in support from every part, candidates have only keys as parts."""
    sets = [frozenset(c) for k in range(len(items) + 1) for c in itertools.combinations(items, k)]
    support = {s: sum(s <= r for r in lists) for s in sets}
    parts = lambda s: [s - {x} for x in s]
    keys = {s for s in sets if all(support[p] != support[s] for p in parts(s))}
    asked = {s for s in sets if s and all(p in keys for p in parts(s))}
    other = {s for s in sets if s not in asked and any(p in keys for p in parts(s))}
    n = lambda own, k: sum(len(s) == k for s in own)
    return [(k, n(asked, k), n(keys, k), n(asked, k), n(other, k)) for k in range(1, max(map(len, keys)) + 2)]


@pytest.mark.parametrize("name", ["toy", "ten"])
def test_traces_follow_their_table(spark, tmp_path, name):
    made = {
        "toy": ("l_returnflag string, l_quantity double", [("A", 5.0), ("N", 30.0), ("R", 12.0), ("N", None), (None, 26.0)], [{"A"}, {"N", "q10", "q25"}, {"q10"}, {"N"}, {"q10", "q25"}]),
        "ten": ("o_orderstatus string, o_orderpriority string, o_totalprice double", [("F", "1-URGENT", 250000.0), ("O", "5-LOW", 1.0), ("P", None, 150000.0), ("F", "2-HIGH", None)], [{"F", "soon", "t100", "t200"}, {"O"}, {"t100"}, {"F", "soon"}]),
    }
    schema, table, lists = made[name]
    spark.createDataFrame(table, schema).write.parquet(str(tmp_path / f"{WANT[name]}.parquet"))
    query, sql = workloads.list_trace(spark, str(tmp_path), name), workloads.list_trace_sql(name)
    found = sorted(tuple(r) for r in query.collect())
    con = duckdb.connect()
    con.execute(f"CREATE VIEW {WANT[name]} AS SELECT * FROM '{tmp_path}/{WANT[name]}.parquet/*.parquet'")
    assert found == sorted(con.execute(sql).fetchall()) == brute(lists, workloads.LISTS[name][0])
