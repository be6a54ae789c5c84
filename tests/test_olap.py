import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from lodecube.olap import colindex, views
from lodecube.olap.delta import DeltaTable
from lodecube.olap.integrity import ColumnCache
from lodecube.olap.model import sales_star
from lodecube.olap.query import CubeQuery, run


def plan(df) -> str:
    return df._jdf.queryExecution().executedPlan().toString()


def test_only_needed_dimensions_are_read(spark, small):
    p = plan(run(sales_star(spark, small), CubeQuery(("pb", "pt"), ("qty",))))
    assert p.count("Join") >= 1 and "customer.parquet" not in p and "orders.parquet" not in p
    assert "l_shipdate" not in p


def test_predicates_reach_the_scan(spark, small):
    df = run(sales_star(spark, small), CubeQuery(("ln",), ("rows",), ("rf = 'A'",), ("rf",)))
    assert "PushedFilters: [IsNotNull(l_returnflag), EqualTo(l_returnflag,A)]" in plan(df)


@settings(max_examples=60, deadline=None)
@given(st.lists(st.integers(0, 5000), max_size=60), st.integers(1, 700))
def test_golomb_round_trip(numbers, m):
    x = np.array(numbers, np.int64)
    assert (colindex.golomb_numbers(colindex.golomb_bytes(x, m), m, len(x)) == x).all()


@settings(max_examples=60, deadline=None)
@given(st.lists(st.text(max_size=8), max_size=50))
def test_front_coding_round_trip(values):
    values = sorted(set(values))
    assert colindex.front_decode(colindex.front_encode(values, 4)) == values


def test_index_holds_every_record(spark):
    df = spark.createDataFrame([(i, "aab"[i % 3] if i != 5 else None) for i in range(10)], "row_id long, v string")
    lists = {r.value: r.doc_ids for r in colindex.build_index(df, "v", "row_id").collect()}
    assert lists == {"a": [0, 1, 3, 4, 6, 7, 9], "b": [2, 8]}
    packed = colindex.compress_index(colindex.build_index(df, "v", "row_id", 4))
    assert colindex.decompress_index(packed).exceptAll(colindex.build_index(df, "v", "row_id", 4).drop("df")).count() == 0


def test_delta_reads_the_same_before_and_after_the_merge(spark):
    df = spark.createDataFrame([(i, f"v{i}") for i in range(20)], "k long, v string")
    t = DeltaTable.create(df, "k")
    t.upsert(spark.createDataFrame([(3, "new"), (99, "more")], "k long, v string"))
    t.delete(spark.createDataFrame([(4,)], "k long"))
    t.upsert(spark.createDataFrame([(4, "again")], "k long, v string"))
    held = t.read()
    before = sorted(held.collect())
    assert dict(before)[3] == "new" and dict(before)[4] == "again" and len(before) == 21
    t.compact()
    assert sorted(t.read().collect()) == before == sorted(held.collect())  # an older reader keeps its files
    assert t.freshness().first().delta_rows == 0


def test_router_takes_the_smallest_view(spark, small):
    model = sales_star(spark, small)
    store = views.materialize_views(model, [("cr", "oy"), ("cr", "ms", "oy")])
    assert store.covering(CubeQuery(("cr",))) == ("cr", "oy")
    assert store.covering(CubeQuery(("ms",))) == ("cr", "ms", "oy")
    answer, view = views.answer(store, model, CubeQuery(("pb",)))
    assert view is None and answer.count() > 0


def test_cache_forgets_what_was_used_longest_ago(spark):
    df = spark.range(5).selectExpr("id as a", "id as b", "id as c")
    cache = ColumnCache(20)
    for c in "abac":
        cache.get(df, "t", c, 10)
    assert [k[1] for k in cache.held] == ["a", "c"]


@pytest.mark.parametrize("name", ["olap_rollup_time", "olap_asof_priority", "olap_delta_read", "join_asof", "join_band", "stream_sessions", "stream_restart", "udf_cogroup", "sink_bucketed"])
def test_queries_against_sql(spark, small, duck, name):
    import __spark_entry__ as entry
    from conftest import rows_of

    assert rows_of(entry.queries()[name](spark, small)) == rows_of(duck.execute(entry.oracle_sql()[name]).df())


def test_late_rows_are_dropped(spark, small):
    import __spark_entry__ as entry

    n = entry.queries()["stream_late_rows"](spark, small).first().counted
    assert 0 < n < spark.read.parquet(f"{small}/events.parquet").count()


def test_a_writer_that_fails_leaves_nothing_behind(spark, monkeypatch):
    schema = "k long, v string"
    t = DeltaTable.create(spark.createDataFrame([(1, "old"), (2, "old")], schema), "k")
    with monkeypatch.context() as m:
        m.setattr(t, "_point", lambda s: (_ for _ in ()).throw(OSError("lost")))
        with pytest.raises(OSError):
            t.upsert(spark.createDataFrame([(1, "HALF")], schema))
    t.upsert(spark.createDataFrame([(2, "good")], schema))
    assert sorted(map(tuple, t.read().collect())) == [(1, "old"), (2, "good")]
    for epoch, value in ((0, "a"), (1, "b"), (0, "a"), (1, "again")):  # batches that come twice
        t.upsert(spark.createDataFrame([(3, value)], schema), stream="s", epoch=epoch)
    t.compact()
    t.upsert(spark.createDataFrame([(3, "late")], schema), stream="s", epoch=1)
    assert dict(map(tuple, t.read().collect()))[3] == "b"
    twice = spark.createDataFrame([(4, "x"), (4, "y")], schema)
    t.upsert(twice)
    one = t.read().filter("k = 4").collect()
    t.upsert(twice.orderBy("v"))
    assert t.read().filter("k = 4").collect() == one and len(one) == 1


@pytest.mark.parametrize(("name", "node"), [("src_memory", "InMemoryTableScan"), ("src_range", "Range (5, ")])
def test_sources_read_a_given_table(spark, small, duck, name, node):
    import __spark_entry__ as entry
    from conftest import rows_of

    found = entry.queries()[name](spark, small)
    plan = found._jdf.queryExecution().executedPlan().toString()
    assert node in plan and "FileScan parquet" in plan and "/orders.parquet" in plan
    assert rows_of(found) == rows_of(duck.execute(entry.oracle_sql()[name]).df())
