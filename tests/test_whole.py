"""Queries over whole tables: the inequality benchmark without its bound on order keys, and all answers looked up."""

import random

import duckdb
import pytest

from livejoin.operators import baselines, ineq, listing
from livejoin.operators.rep import live, present
from livejoin.workloads import registry, specs
from tests.test_engine import added, brute, content, frames, random_data, random_update, spec_of
from tests.test_queries import SF, con, same  # noqa: F401

NAMES = sorted(n for n in registry.queries() if n.endswith("_count") and "_whole_" in n or n in registry.WHOLE_GROUPS)


@pytest.fixture(scope="module")
def lines(tmp_path_factory):
    """Three slices with ties and nulls, most of them of order keys above the old bound."""
    r, folder = random.Random(7), tmp_path_factory.mktemp("whole")
    price = lambda: None if r.random() < 0.1 else r.randrange(900, 915)
    rows = ", ".join(f"({r.randrange(1, 5000)}, {k % 3 + 1}, {r.randrange(50)}, {r.randrange(40)}, {price() or 'NULL'}, {r.randrange(1, 9)})" for k in range(54))
    c = duckdb.connect()
    c.execute(f"copy (select l_orderkey, l_linenumber, l_partkey, l_suppkey, CAST(p AS DOUBLE) AS l_extendedprice, CAST(q AS DOUBLE) AS l_quantity from (values {rows}) t(l_orderkey, l_linenumber, l_partkey, l_suppkey, p, q)) to '{folder}/lineitem.parquet' (format parquet)")
    c.execute(f"create view lineitem as select * from '{folder}/lineitem.parquet'")
    assert c.execute("select count(*) from lineitem where l_orderkey >= 200").fetchone()[0] > 40
    return c, str(folder)


def _plain_sql(name):
    """The plain join, of all pairs and triples."""
    if name in registry.WHOLE_GROUPS:
        return specs.sql_of(registry.WHOLE[name])
    base, _, rest = name.partition("_whole_")
    q = specs.sql_of(registry.WHOLE[base], registry.final_sql) if rest == "update_count" else specs.sql_of(registry.WHOLE[base])
    return f"SELECT CAST(sum(cnt) AS BIGINT) AS total FROM ({q}) q"


@pytest.mark.parametrize("name", NAMES)
def test_whole_slices(spark, lines, name):
    c, folder = lines
    df = registry.queries()[name](spark, folder).cache()
    same(df, c, _plain_sql(name))
    same(df, c, registry.oracle_sql()[name])


@pytest.mark.parametrize("name", [f"w_i{k}" for k in range(1, 10)])
def test_listing_without_the_bound(spark, lines, name):
    c, folder = lines
    spec = registry.WHOLE[name]
    same(present(live(spark, spec, registry.tables_of(spark, folder, spec), on_cyclic="recompute").result(), spec.out), c, specs.sql_of(spec))


def test_linear_size_of_the_whole_slices(spark, lines):
    assert all(r.linear for r in registry.queries()["m_linear_size_i4_whole"](spark, lines[1]).collect())


@pytest.mark.parametrize("name", ["w_fq4", "w_fq3"])
def test_every_answer_is_looked_up(spark, con, name):  # noqa: F811
    df = registry.queries()[f"{name}_contains_whole"](spark, SF).cache()
    same(df, con, registry.oracle_sql()[f"{name}_contains_whole"])
    answers = con.execute(f"select count(*) from ({specs.sql_of(registry.ALL[name])}) q").fetchone()[0]
    assert df.where("found").count() == answers and df.where("found and ck % 7 <> 0").count() > 0


def test_first_answers(spark, con, monkeypatch):  # noqa: F811
    rows = [tuple(r) for r in registry.queries()["w_fq4_first_answers"](spark, SF).collect()]
    spec = registry.ALL["w_fq4"]
    full = set(con.execute(f"select {', '.join(spec.out)}, cnt from ({specs.sql_of(spec)}) q").fetchall())
    assert len(set(rows)) == len(rows) == 10 and set(rows) <= full
    first = registry._first_answers
    monkeypatch.setattr(registry, "_first_answers", lambda *a: first(*a).withColumn("ck", registry.F.col("ck") - 10**6))
    assert registry.queries()["w_fq4_first_rows"](spark, SF).count() == 0  # wrong answers are no longer counted


@pytest.mark.parametrize("name", ["w_i3_whole_count", "w_i3_whole_update_count"])
def test_a_count_beyond_a_long(spark, tmp_path, name):
    """Three slices of few prices, rising: every three lines of them are a chain."""
    n = 2_400_000
    keys = [f"select 10 * range + 2 as l_orderkey, {k} as l_linenumber, range % 7 as l_partkey, range % 11 as l_suppkey, CAST(10 * {k} + range % 4 AS DOUBLE) as l_extendedprice, CAST(1 AS DOUBLE) as l_quantity from range({n})" for k in (1, 2, 3)]
    duckdb.execute(f"copy ({' union all '.join(keys)}) to '{tmp_path}/lineitem.parquet' (format parquet)")
    assert int(registry.queries()[name](spark, str(tmp_path)).first().total) == n**3 > 2**63


@pytest.mark.parametrize("name", ["w_fq3_contains", "w_fq3_contains_whole"])
def test_answers_are_looked_up_without_writing_them(spark, con, monkeypatch, name):  # noqa: F811
    def refuse(df):
        raise AssertionError("the answer was written down")

    monkeypatch.setattr(registry, "materialise", refuse)
    same(registry.queries()[name](spark, SF), con, registry.oracle_sql()[name])


def test_a_change_is_summed_up_only_where_both_terms_have_it(spark, con, monkeypatch):  # noqa: F811
    summed, real = [], listing.project
    monkeypatch.setattr(listing, "project", lambda rows, names: summed.append(rows.count()) or real(rows, names))
    df = registry.queries()["w_fq3_delta"](spark, SF).cache()
    same(df, con, registry.oracle_sql()["w_fq3_delta"])
    assert 4 * sum(summed) < df.count()


@pytest.mark.parametrize("name", ["b_delta1_fq3", "b_deltah_fq3"])
def test_baselines_sum_up_no_rows_that_are_distinct(spark, con, monkeypatch, name):  # noqa: F811
    summed, real = [], baselines.project
    monkeypatch.setattr(baselines, "project", lambda rows, names: summed.append(names) or real(rows, names))
    same(registry.queries()[name](spark, SF), con, registry.oracle_sql()[name])
    assert not any({"ck", "sk"} <= set(names) for names in summed)


@pytest.mark.parametrize("name", ["w_i10", "w_i10_update"])
def test_customers_are_listed_by_ranks_at_once(spark, con, monkeypatch, name):  # noqa: F811
    """The customers themselves are ranked and dealt to tasks, not only their distinct balances."""
    met, real = [], ineq._ranked_join
    monkeypatch.setattr(ineq.expand, "__defaults__", (16, None, 0))
    monkeypatch.setattr(ineq, "DEAL", 5000)
    monkeypatch.setattr(ineq, "_ranked_join", lambda left, child, *rest: met.append(set(child.columns)) or real(left, child, *rest))
    same(registry.queries()[name](spark, SF), con, registry.oracle_sql()[name])
    assert len(met) == 1 and {"ck", "cb"} <= met[0]


@pytest.mark.parametrize("name", ["b_delta1_fq3", "b_deltah_fq3"])
def test_kept_joins_are_never_shuffled(spark, con, monkeypatch, name):  # noqa: F811
    """Large joins and their changes are made, kept and summed up in the parts that one relation is dealt to."""
    monkeypatch.setattr(baselines, "PAIRS", 10)
    monkeypatch.setattr(baselines, "PART", 5)
    df = registry.queries()[name](spark, SF)
    same(df, con, registry.oracle_sql()[name])
    plan = df._jdf.queryExecution().executedPlan().toString()
    assert "HashAggregate" in plan and "Exchange" not in plan


@pytest.mark.parametrize("case", ["r:xy s:yz", "r:xy s:yz t:zu", "r:xy s:yz t:yu", "r:xy r:yz"])
@pytest.mark.parametrize("engine", [baselines.FirstOrder, baselines.HigherOrder])
def test_kept_parts_over_updates(spark, monkeypatch, engine, case):
    """Updates that are told apart, hit the same tuples again and are written whole in between, with a null that joins nothing."""
    monkeypatch.setattr(baselines, "PAIRS", 0)
    monkeypatch.setattr(baselines, "PART", 3)
    monkeypatch.setattr(baselines, "COMPACT", 2)
    monkeypatch.setattr(baselines, "SENT", 25)
    spec, r = spec_of(case, sorted(set(case) & set("xyzu"))), random.Random(case)
    data = random_data(r, sorted({a.table for a in spec.atoms}), 9)
    data["r"] += [(2, None, 2)] if "s" in data else []
    kept = engine(spark, spec, frames(spark, data))
    assert kept.dealing
    for _ in range(3):
        update, before = random_update(r, data), brute(spec, data)
        returned = kept.update(frames(spark, update))
        data = added(data, update)
        after = brute(spec, data)
        assert content(kept.result()) == after
        if returned is not None:
            assert content(returned) == {k: after.get(k, 0) - before.get(k, 0) for k in before.keys() | after.keys() if after.get(k, 0) != before.get(k, 0)}


def test_tasks_of_plain_sql_stay_small(spark):
    """The pairs that a task groups do not grow with the tables."""
    tables = {"customer": spark.range(6000).withColumnRenamed("id", "c_custkey"), "supplier": spark.range(1000).withColumnRenamed("id", "s_suppkey")}
    spread = baselines.dealt(registry.ALL["w_i10"], tables, 1000)
    assert spread["customer"].rdd.getNumPartitions() == 6001
