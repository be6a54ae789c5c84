from fractions import Fraction
from itertools import combinations

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from lodecube.catalog import mining as catalog
from lodecube.catalog.mining import STAR10, parted, star10
from lodecube.mining import baselines, distributed, measures, rules, star
from lodecube.mining.buc_local import search
from lodecube.mining.miner import mine_itemsets
from lodecube.mining.spec import local_threshold, threshold

ABCD = ["a", "b", "c", "d"]
ROWS = [("x", 1, "p", None), ("x", 1, "q", "u"), ("y", 1, "p", "u"), ("x", 2, "p", "u"), ("z", 2, None, "u"), ("x", 1, "p", "u"), ("y", 2, "q", None), ("x|=", 1, "p", "u")]


def brute(rows, attrs, g, deepest=9):
    """All itemsets by enumeration of every row's subsets."""
    esc = lambda v: str(v).replace("\\", "\\\\").replace("|", "\\|").replace("=", "\\=")
    count = {}
    for r in rows:
        items = [f"{a}={esc(v)}" for a, v in zip(attrs, r) if v is not None]
        for k in range(1, min(len(items), deepest) + 1):
            for c in combinations(items, k):
                count["|".join(c)] = count.get("|".join(c), 0) + 1
    return {k: v for k, v in count.items() if v >= g}


def as_dict(df):
    return {r.itemset: r.support for r in df.collect()}


@pytest.fixture(scope="module")
def hand(spark):
    return spark.createDataFrame(ROWS, "a string, b int, c string, d string")


def test_thresholds_are_exact():
    assert threshold("7%", 100) == 7 and threshold("0.07", 100) == 7  # in floats 7.000000000000001
    assert threshold(Fraction(1, 3), 10) == 4 and threshold("0%", 10) == 1 and threshold(5, 10) == 5
    assert local_threshold(10, 0, 100) == 1 and local_threshold(10, 25, 100) == 3
    with pytest.raises(TypeError):
        threshold(0.07, 100)


@pytest.mark.parametrize("engine", ["frame", "local", "by_first_item", "auto"])
@pytest.mark.parametrize("support", [1, 2, 4])
def test_engines_equal_brute_force(hand, engine, support):
    assert as_dict(mine_itemsets(hand, ABCD, support, engine=engine)) == brute(ROWS, ABCD, support)


@pytest.mark.parametrize("order", ["cardinality", "ascending", "skew", "given", "auto"])
def test_order_changes_nothing(hand, order):
    assert as_dict(mine_itemsets(hand, ABCD, 2, order=order, max_size=2)) == brute(ROWS, ABCD, 2, 2)


def test_nulls_and_empty(spark, hand):
    nulls = [tuple("\\N" if v is None else v for v in r) for r in ROWS]
    got = as_dict(mine_itemsets(hand, ABCD, 2, null_as_item=True))
    assert got == {k.replace("\\\\N", "\\N"): v for k, v in brute(nulls, ABCD, 2).items()}
    assert mine_itemsets(hand.limit(0), ABCD, "10%").count() == 0
    one = hand.selectExpr("cast(null as string) as a", "1 as b")
    assert as_dict(mine_itemsets(one, ["a", "b"], "100%")) == {"b=1": 8}


@settings(max_examples=30, deadline=None)
@given(st.lists(st.tuples(*[st.integers(0, 3)] * 4), min_size=1, max_size=40), st.integers(1, 6))
def test_task_search_against_enumeration(rows, g):
    names = "abcd"
    got = {"|".join(f"{names[a]}={c}" for a, c in items): s for items, s in search(np.array(rows, np.int32), np.ones(len(rows), np.int64), g, 4)}
    assert got == brute([tuple(v or None for v in r) for r in rows], names, g)


def test_parts_give_the_whole(spark, small):
    whole = as_dict(mine_itemsets(star10(spark, small), STAR10, "4%"))
    assert len(whole) == 551  # fixture
    for parts, options in ((1, {}), (4, {"engine": "frame"}), (7, {}), (4, {"prune": False}), (4, {"bundle": False, "restrict": False})):
        p = distributed.run_phases(parted(spark, small, parts), STAR10, "4%", **options)
        assert as_dict(distributed.readable(p.table, p.final)) == whole
        assert p.report["final"] == 551
        if parts == 4 and p.report.get("trie_nodes"):
            assert p.report["trie_nodes"] <= p.report["items_in_missing"]


def test_fifteen_attributes_have_no_bound_on_size(spark, small, monkeypatch):
    q = catalog.queries()
    assert as_dict(q["dist_star15_P11_6pct"](spark, small)) == as_dict(q["fi_star15_6pct"](spark, small))
    whole = as_dict(q["fi_star15_1pct"](spark, small))
    assert max(k.count("|") for k in whole) >= 3
    assert {k: v for k, v in whole.items() if k.count("|") < 3} == as_dict(q["fi_star15_k3_1pct"](spark, small))
    few = [tuple(r) for r in catalog.star15(spark, small).select(*catalog.STAR15).limit(25).collect()]
    schema = catalog.star15(spark, small).select(*catalog.STAR15).schema
    monkeypatch.setattr(catalog, "star15", lambda spark, d: spark.createDataFrame(few, schema))
    want = brute(few, catalog.STAR15, 3, 15)  # 12 % of 25 rows
    assert as_dict(catalog.star_items("12%", None)(spark, small)) == want and max(k.count("|") for k in want) >= 3
    deep = {r.antecedent for r in catalog.rules_of(catalog.star_items("12%", None), strict=True)(spark, small).collect()}
    assert max(k.count("|") for k in deep) >= 2


def test_phase_counters_of_the_fixture(spark):
    r = distributed.run_phases(parted(spark, "/root/testdata/sf0.01", 8), STAR10, "4%").report
    want = {"candidates": 563, "local_sets": 4126, "complete": 459, "frequent_inexact": 1, "reachable": 97, "unreachable": 6, "missing_pairs": 336, "final": 516}
    assert {k: r[k] for k in want} == want


def test_empty_part_and_more_parts_than_rows(spark, hand):
    df = distributed.split_round_robin(hand.withColumn("k", __import__("pyspark").sql.functions.monotonically_increasing_id()), 20, order_by=["k"]).drop("k")
    assert df.groupBy("part_id").count().count() == 8
    assert as_dict(distributed.mine_distributed(df, ABCD, 3, parts=list(range(20)))) == brute(ROWS, ABCD, 3)


def test_baselines_agree(hand):
    want = brute(ROWS, ABCD, 2)
    assert as_dict(baselines.mine_apriori(hand, ABCD, 2)) == want
    assert as_dict(baselines.mine_cube(hand, ABCD, 2)) == want
    assert as_dict(baselines.mine_enumerate(hand, ABCD, 2, 4)) == want


def test_rules(hand):
    found = mine_itemsets(hand, ABCD, 2)
    support = as_dict(found)
    got = {(r.antecedent, r.consequent): r for r in rules.generate_rules(found, "75%").collect()}
    want = 0
    for items, s in support.items():
        parts = __import__("re").split(r"(?<!\\)\|", items)
        for k in range(1, len(parts)):
            for c in combinations(parts, k):
                a, rest = "|".join(c), "|".join(x for x in parts if x not in c)
                if 4 * s >= 3 * support[a]:
                    want += 1
                    assert got[a, rest].confidence == pytest.approx(s / support[a], abs=1e-6)
    assert want == len(got) > 0
    single = rules.generate_rules(found, "75%", consequent="single")
    assert {(r.antecedent, r.consequent) for r in single.collect()} == {k for k in got if not __import__("re").search(r"(?<!\\)\|", k[1])}


def test_inflation_changes_nothing(hand):
    one, many = as_dict(mine_itemsets(hand, ABCD, "25%")), as_dict(mine_itemsets(measures.inflate(hand, 100), ABCD, "25%"))
    assert many == {k: 100 * v for k, v in one.items()}


def test_ordering_measure(spark):
    from lodecube.catalog.mining import ADVERSE, adverse

    cells = {o: measures.cells_read(adverse(spark, "/root/testdata/sf0.001"), ADVERSE, "1%", o).agg({"cells": "sum"}).first()[0] for o in ("cardinality", "skew")}
    assert min(cells.values()) > 0 and cells["skew"] != cells["cardinality"]  # the counter tells orders apart


def test_advice_counts_all_rows_and_sizes(spark):
    # each b goes with a but for one row, which a sample can miss
    odd = [f"CASE WHEN id = {7919 * k + 1} THEN 7 ELSE id % 50 % 2 END AS b{k}" for k in range(1, 7)]
    df, attrs = spark.range(60_000).selectExpr("id % 50 AS a", *odd), ["a", *(f"b{k}" for k in range(1, 7))]
    got = star.suggest_parameters(df, attrs, shares=("20%", "2%")).collect()
    assert [r.attributes for r in got] == [", ".join(attrs)] * 2
    assert [r.predicted_itemsets for r in got] == [2 * (2**6 - 1), 2 * (2**6 - 1) + 50 * 2**6 - 6 * 2**5]  # an odd row takes its a and b below 1 200 rows
    assert star.suggest_parameters(df.limit(0), attrs).count() == 4


def test_scaling_measures():
    assert measures.speedup({1: 10.0, 2: 5.0}) == {1: 1.0, 2: 2.0}
    assert measures.ratio_to_ideal({1: 10.0, 4: 5.0}) == {1: 1.0, 4: 2.0}


def test_frame_engine_has_no_python(spark, small):
    plan = mine_itemsets(star10(spark, small), STAR10, "10%", engine="frame")._jdf.queryExecution().toString()
    assert "Python" not in plan and "Arrow" not in plan


def test_more_attributes_than_a_word_has_bits(spark):
    names = [f"a{i:02d}" for i in range(70)]
    df = spark.range(3).selectExpr("cast(id % 2 as int) AS part_id", *[f"'v' AS {n}" for n in names])
    for engine in ("frame", "by_first_item"):
        got = as_dict(mine_itemsets(df, names, "100%", max_size=2, engine=engine))
        assert len(got) == 70 + 70 * 69 // 2 and set(got.values()) == {3}, engine
    assert "a00=v|a69=v" in got
    # a part with fewer such rows than its threshold: recounts walk long suffixes too
    skewed = spark.range(6).selectExpr("cast(id % 2 as int) AS part_id", *[f"CASE WHEN id % 2 = 0 OR id = 1 THEN 'v' END AS {n}" for n in names])
    assert as_dict(distributed.mine_distributed(skewed, names, "60%", max_size=2)) == {k: 4 for k in got}


def test_parts_too_large_for_a_task_are_still_exact(spark, small, monkeypatch):
    from lodecube.mining import buc_local

    t = distributed.prepare_parts(parted(spark, small, 2), catalog.MiningSpec(tuple(STAR10), "6%"))
    largest = t.rows.groupBy("part_id").count().agg({"count": "max"}).first()[0]
    assert distributed.fitting_engine(t) == "local" and distributed.fitting_engine(t, largest) == "by_first_item" and distributed.fitting_engine(t, largest - 1) == "by_first_item" and distributed.fitting_engine(t, 50) == "frame"
    whole = as_dict(mine_itemsets(star10(spark, small), STAR10, "6%"))
    monkeypatch.setattr(buc_local, "TASK_ROWS", 50)
    assert as_dict(distributed.mine_distributed(parted(spark, small, 2), STAR10, "6%")) == whole


def test_rules_of_many_items(spark):
    wide = spark.createDataFrame([("|".join(f"i{k}=1" for k in range(40)), 40, 5)] + [("|".join(f"i{k}=1" for k in range(40) if k != out), 39, 5) for out in range(40)], "itemset string, size int, support long")
    assert rules.generate_rules(wide.filter("size = 40").union(wide.filter("size = 39")), "80%", consequent="single").filter("size(split(antecedent, '[|]')) = 39").count() == 40
    with pytest.raises(Exception, match="too many splits"):
        rules.generate_rules(wide, "80%").count()


def test_looking_at_partitions_runs_no_shuffle(spark, small):
    from lodecube.plans.workspace import spread
    from lodecube.sources.tables import load

    joined = load(spark, small, "lineitem").hint("merge").join(load(spark, small, "orders"), catalog.F.expr("l_orderkey = o_orderkey"))
    spark.sparkContext.setJobGroup("spread", "spread")
    try:
        spread(joined)
    finally:
        spark.sparkContext.setJobGroup("tests", "tests")
    assert not list(spark.sparkContext.statusTracker().getJobIdsForGroup("spread"))


@pytest.mark.parametrize("most", [10, 2_000_000])
def test_coded_star_has_the_rows_of_the_plain_one(spark, small, monkeypatch, most):
    from lodecube.olap import model
    from lodecube.sources.tables import STAR15

    monkeypatch.setattr(model, "BROADCAST_ROWS", most)
    star = model.sales_star(spark, small)
    star.fact = star.fact.withColumn("l_returnflag", catalog.F.expr("nullif(l_returnflag, 'A')"))
    coded, plain = star.coded_frame(STAR15, keep=["l_orderkey"]), star.frame(STAR15, keep=["l_orderkey"])
    assert coded.dtypes == plain.dtypes and not coded.exceptAll(plain).count() and not plain.exceptAll(coded).count()


def test_search_sums_weights_beyond_doubles():
    codes, weight = np.array([[1, 1], [1, 2], [0, 1]], np.int32), np.array([1 << 53, 1, 1])
    assert dict((tuple(i), s) for i, s in search(codes, weight, 1, 2)) == {((0, 1),): (1 << 53) + 1, ((1, 1),): (1 << 53) + 1, ((1, 2),): 1, ((0, 1), (1, 1)): 1 << 53, ((0, 1), (1, 2)): 1}


def test_a_large_join_carries_one_number_for_all_attributes(spark, small, monkeypatch):
    import re

    from lodecube.olap import model
    from lodecube.sources.tables import STAR15

    monkeypatch.setattr(model, "BROADCAST_ROWS", 250)  # only orders are more
    star = model.sales_star(spark, small)
    coded, plain = star.coded_frame(STAR15, keep=["l_linenumber"]), star.frame(STAR15, keep=["l_linenumber"])
    assert coded.dtypes == plain.dtypes and not coded.exceptAll(plain).count() and not plain.exceptAll(coded).count()
    # the fact's side of the join has its key, what is kept, and one number
    narrow = star.coded_frame(STAR15)._jdf.queryExecution().optimizedPlan().toString()
    assert re.search(r"Project \[l_orderkey#\d+L?, .* AS _codes#\d+L?\]", narrow)


@pytest.mark.parametrize("most", [10, 250])
def test_a_large_join_is_run_by_parts_and_its_numbers_are_written_once(spark, small, monkeypatch, most):
    from lodecube.mining import miner
    from lodecube.olap import model
    from lodecube.plans import workspace
    from lodecube.sources.tables import STAR15

    monkeypatch.setattr(model, "BROADCAST_ROWS", most)
    monkeypatch.setattr(model, "SHUFFLED_ROWS", 2_500)  # of 6 000 facts and 1 500 orders
    star = model.sales_star(spark, small)
    coded, plain = star.coded_frame(STAR15, keep=["l_orderkey"]), star.frame(STAR15, keep=["l_orderkey"])
    assert coded.dtypes == plain.dtypes and not coded.exceptAll(plain).count() and not plain.exceptAll(coded).count()
    before, real, names = len(workspace._made), model.materialize, []
    monkeypatch.setattr(model, "materialize", lambda df, name, *a: names.append((name, df.columns)) or real(df, name, *a))
    monkeypatch.setattr(miner, "materialize", lambda df, name, *a: names.append((name, df.columns)) or real(df, name, *a))
    got = as_dict(mine_itemsets(star.coded_frame(STAR15), STAR15, "4%", max_size=2))
    joined = [columns for name, columns in names if name == "joined"]
    assert len(joined) % 3 == 0 and joined and "attributes" not in [name for name, _ in names] and len(workspace._made) > before
    assert "l_orderkey" not in joined[-1] and all(c.endswith("_code") for c in joined[-1])
    assert got == as_dict(mine_itemsets(plain.select(*STAR15), STAR15, "4%", max_size=2))


@pytest.mark.parametrize("most, attrs", [(10, ["rf", "os", "sr"]), (250, ["rf", "quantity", "oy"]), (250, ["rf", "ls", "cr", "pb"]), (2_000_000, ["rf", "os"]), (250, ["rf"])])
def test_counted_star_has_the_rows_of_the_plain_one(spark, small, monkeypatch, most, attrs):
    from collections import Counter

    from lodecube.olap import model

    monkeypatch.setattr(model, "BROADCAST_ROWS", most)
    monkeypatch.setattr(model, "COUNTED_ROWS", 6_500)  # of 12 000 facts
    star = model.sales_star(spark, small)
    star.fact = star.fact.withColumn("l_returnflag", catalog.F.expr("nullif(l_returnflag, 'A')"))
    star.fact = star.fact.unionByName(star.fact)
    found, counted = star.counted_frame(attrs), Counter()
    assert found.columns == [*attrs, model.WEIGHT]
    rows = found.collect()
    for *values, n in rows:
        counted[tuple(values)] += n
    assert counted == Counter(tuple(r) for r in star.frame(attrs).collect())
    assert len(rows) == 12_000 if "quantity" in attrs else len(rows) <= 2 * len(counted)
    with pytest.raises(ValueError):
        star.counted_frame(["none"])


@pytest.mark.parametrize("query, share", [("fi_star15_k3_1pct", "1%"), ("fi_star15_k3_0_5pct", "0.5%")])
def test_large_star_writes_equal_rows_once(spark, small, monkeypatch, tmp_path, query, share):
    from pathlib import Path

    from lodecube.olap import model
    from lodecube.sources.tables import STAR15, load

    for table in Path(small).glob("*.parquet"):
        if table.stem != "lineitem":
            (tmp_path / table.name).symlink_to(table)
    fact, times = load(spark, small, "lineitem"), 5
    fact.withColumn("copy", catalog.F.explode(catalog.F.sequence(catalog.F.lit(1), catalog.F.lit(times)))).drop("copy").write.parquet(str(tmp_path / "lineitem.parquet"))
    once = as_dict(mine_itemsets(model.sales_star(spark, small).coded_frame(STAR15), STAR15, share, max_size=3))
    monkeypatch.setattr(model, "BROADCAST_ROWS", 250)  # only orders are more
    for name in ("SHUFFLED_ROWS", "COUNTED_ROWS"):
        monkeypatch.setattr(model, name, 10_000, raising=False)
    real, written = model.materialize, []

    def kept(df, name, *a):
        out = real(df, name, *a)
        written.append((name, out))
        return out

    monkeypatch.setattr(model, "materialize", kept)
    assert as_dict(catalog.queries()[query](spark, str(tmp_path))) == {k: times * n for k, n in once.items()}
    joined = [out.count() for name, out in written if name == "joined"]
    assert len(joined) == 3 and sum(joined) <= fact.count()  # not all their copies


def test_mining_weighted_rows(spark):
    rows = [("x", "p", 3), ("x", "q", 1), (None, "q", 2), ("y", "q", 1 << 40), ("x", "p", 1)]
    df = spark.createDataFrame(rows, "a string, b string, n bigint")
    n = sum(r[2] for r in rows)
    for engine in ("by_first_item", "local"):
        got = as_dict(mine_itemsets(df, ["a", "b"], 4, engine=engine, weight="n"))
        assert got == {"a=x": 5, "a=y": 1 << 40, "b=p": 4, "b=q": (1 << 40) + 3, "a=x|b=p": 4, "a=y|b=q": 1 << 40}
    assert as_dict(mine_itemsets(df.filter("n < 9"), ["a", "b"], "50%", weight="n")) == {"a=x": 5, "b=p": 4, "a=x|b=p": 4}
    assert set(as_dict(mine_itemsets(df, ["a", "b"], "99%", weight="n"))) == {"a=y", "b=q", "a=y|b=q"} and n > 1 << 40
    assert not as_dict(mine_itemsets(df.limit(0), ["a", "b"], "1%", weight="n"))
    with pytest.raises(ValueError):
        mine_itemsets(df, ["a", "n"], 1, weight="n")


@settings(max_examples=30, deadline=None)
@given(st.lists(st.tuples(*[st.integers(0, 3)] * 4), min_size=1, max_size=40), st.integers(1, 6), st.integers(1, 4), st.sampled_from([1, 1 << 50]))
def test_pattern_growth_against_enumeration(rows, g, deepest, times):
    names = "abcd"
    got = {"|".join(f"{names[a]}={c}" for a, c in sorted(items)): s for items, s in baselines.grow(np.array(rows, np.int16), np.full(len(rows), times, np.int64), g * times, deepest)}
    assert got == {k: v * times for k, v in brute([tuple(v or None for v in r) for r in rows], names, g, deepest).items()}


def test_pattern_growth_searches_equal_rows_once(spark, hand, monkeypatch):
    searched, real = [], baselines.mine_packed
    monkeypatch.setattr(baselines, "mine_packed", lambda rows, *a: searched.append(rows.count()) or real(rows, *a))
    for times in (1, 1000):
        got = as_dict(baselines.mine_fpgrowth(measures.inflate(hand, times), ABCD, "25%"))
        assert got == {k: times * v for k, v in brute(ROWS, ABCD, 2).items()}
    assert searched[0] == searched[1] <= len(ROWS)
    assert as_dict(baselines.mine_fpgrowth(hand, ABCD, 2, 2)) == brute(ROWS, ABCD, 2, 2)
    assert baselines.mine_fpgrowth(hand.limit(0), ABCD, "10%").count() == 0
    monkeypatch.setattr(baselines.buc_local, "TASK_ROWS", 2)  # level by level
    assert as_dict(baselines.mine_fpgrowth(hand, ABCD, 2)) == brute(ROWS, ABCD, 2)
    names = [f"a{i:02d}" for i in range(70)]  # more bits than a packed row has
    wide = as_dict(baselines.mine_fpgrowth(spark.range(2).selectExpr(*[f"'v' AS {n}" for n in names]), names, "100%", 2))
    assert len(wide) == 70 + 70 * 69 // 2 and set(wide.values()) == {2}


@settings(max_examples=40, deadline=None)
@given(st.lists(st.tuples(*[st.integers(0, 3)] * 4), max_size=40), st.lists(st.tuples(*[st.integers(0, 4)] * 4), max_size=20), st.sampled_from([1, 1 << 60]))
def test_task_counts_against_enumeration(rows, wanted, times):
    from lodecube.mining.buc_local import count

    codes, asked = np.array(rows, np.int16).reshape(-1, 4), np.array(sorted(set(wanted)), np.int16).reshape(-1, 4)
    truth = [sum(times for r in rows if all(not v or v == x for v, x in zip(w, r))) for w in asked.tolist()]
    if times * len(rows) < 1 << 63:
        assert count(codes, np.full(len(rows), times), asked).tolist() == truth


@pytest.mark.parametrize("support, deepest", [(1, None), (2, 2), (4, None), (7, 3)])
def test_search_by_blocks_against_brute_force(spark, hand, monkeypatch, support, deepest):
    from lodecube.mining import buc_local

    for rows in (2, 16, 24):  # each partition has blocks, has less than one, or they differ
        monkeypatch.setattr(buc_local, "BLOCK_ROWS", rows)
        assert as_dict(mine_itemsets(hand, ABCD, support, engine="by_block", max_size=deepest)) == brute(ROWS, ABCD, support, deepest or 9)
    assert not as_dict(mine_itemsets(hand.limit(0), ABCD, support, engine="by_block"))
    assert not as_dict(mine_itemsets(hand, ABCD, 9, engine="by_block"))


@pytest.mark.parametrize("query, plain, share", [("fi_star15_k3_0_5pct", 3, "0.5%"), ("fi_star15_2pct", None, "2%")])
def test_many_different_rows_are_searched_where_they_lie(spark, small, monkeypatch, query, plain, share):
    from lodecube.mining import buc_local, miner
    from lodecube.olap import model

    truth = as_dict(mine_itemsets(model.sales_star(spark, small).coded_frame(catalog.STAR15), catalog.STAR15, share, max_size=plain))
    names = []
    for module in (buc_local, miner):
        real = module.materialize
        monkeypatch.setattr(module, "materialize", lambda df, name, *a, real=real: names.append(name) or real(df, name, *a))
    monkeypatch.setattr(buc_local, "TASK_ROWS", 1_000)  # of 6 000, nearly all different
    monkeypatch.setattr(buc_local, "BLOCK_ROWS", 2_000)
    monkeypatch.setattr(buc_local, "COUNTED_AT_ONCE", 1_000)
    monkeypatch.setattr(miner, "TASK_ROWS", 1_000, raising=False)  # where it was before
    assert as_dict(catalog.queries()[query](spark, small)) == truth
    assert "blocks" in names and "rows" not in names  # rows are neither shuffled nor written again


def test_missing_pairs_are_counted_in_rows_as_numbers(spark, small, monkeypatch):
    from conftest import rows_of

    from lodecube.mining import buc_local

    t = distributed.prepare_parts(parted(spark, small, 3), catalog.MiningSpec(tuple(STAR10), "4%"))
    local = distributed.mine_local(t)
    missing = distributed.materialize(distributed.missing_pairs(distributed.classify(distributed.consolidate(local, t.parts), t.parts, t.minimum), t.parts, local), "missing")
    reports, names = ({}, {}), []
    truth = rows_of(distributed.recount(t.item_rows(), missing, 10, report=reports[0]))
    real = distributed.materialize
    monkeypatch.setattr(distributed, "materialize", lambda df, name, *a: names.append(name) or real(df, name, *a))
    monkeypatch.setattr(buc_local, "COUNTED_AT_ONCE", 300)
    assert rows_of(distributed.recount(t.rows, missing, 10, report=reports[1], widths=t.widths)) == truth
    assert len(truth) > 21 and reports[0] == reports[1]
    assert "recount" not in names  # no level of rows is written
