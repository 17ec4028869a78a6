"""The registered engine queries against their SQL on the smallest tables."""

import duckdb
import pytest

from livejoin.workloads import registry, surroundings

SF = "/root/testdata/sf0.001"
CHOSEN = ["w_h3", "w_h9", "w_fq3_delta", "w_i4_update", "w_i9", "w_fraud_step", "w_mm_update", "w_d7_update", "b_deltah_fq3", "w_extremes", "push_tuple_seq", "w_fq3_stored"]


@pytest.fixture(scope="module")
def con():
    c = duckdb.connect()
    for t in ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events", "embeddings"):
        c.execute(f"create view {t} as select * from '{SF}/{t}.parquet'")
    return c


def same(df, con, sql):
    cursor = con.execute(sql)
    names = [d[0] for d in cursor.description]
    assert sorted(names) == sorted(df.columns)
    tidy = lambda v: round(v, 4) if isinstance(v, float) else v
    want = sorted((tuple(tidy(v) for v in r) for r in cursor.fetchall()), key=str)
    got = sorted((tuple(tidy(r[n]) for n in names) for r in df.collect()), key=str)
    assert got == want


@pytest.mark.parametrize("name", CHOSEN)
def test_engine(spark, con, name):
    same(registry.queries()[name](spark, SF), con, registry.oracle_sql()[name])


@pytest.mark.parametrize("name", sorted(surroundings.OPS))
def test_surroundings(spark, con, name):
    df, sql = surroundings.queries()[name](spark, SF), surroundings.oracle_sql().get(name)
    if sql:
        same(df, con, sql)
    else:
        assert df.collect()


def test_measures(spark):
    assert all(r.linear for r in registry.queries()["m_linear_size_fqx"](spark, SF).collect())
    assert all(r.changed >= 0 for r in registry.queries()["m_update_work_fq3"](spark, SF).collect())
    assert any(r.rows > 0 for r in registry.queries()["m_dead_probes_h3"](spark, SF).collect())


def test_entry(spark):
    import __spark_entry__ as e

    assert e.entry(spark).count() == 136
    assert set(e.oracle_sql()) <= set(e.queries())


@pytest.mark.parametrize("piece", [400, 10**6])
def test_broadcasts_are_bounded(spark, con, monkeypatch, piece):
    """The smaller side is sent, whole or in pieces, and never the larger one."""
    sent, send = [], surroundings.F.broadcast
    monkeypatch.setattr(surroundings, "PIECE", piece)
    monkeypatch.setattr(surroundings.F, "broadcast", lambda df: sent.append((df.columns[0], df.count())) or send(df))
    df = surroundings.queries()["op_join_broadcast"](spark, SF)
    same(df, con, surroundings.oracle_sql()["op_join_broadcast"])
    orders = con.execute("select count(*) from orders").fetchone()[0]
    assert {c for c, _ in sent} == {"o_orderkey"} and sum(n for _, n in sent) == orders and (len(sent) == -(-orders // piece))
    assert max(n for _, n in sent) < 1.3 * piece


def test_class_report_reads_the_tables(spark, con):
    df = registry.queries()["class_report"](spark, SF).cache()
    same(df, con, registry.oracle_sql()["class_report"])
    size = {r.name: r["size"] for r in df.collect()}
    assert len(size) == len(registry.ALL) and size["w_fq3"] == con.execute("select (select count(*) from customer) + (select count(*) from supplier) + (select count(*) from nation)").fetchone()[0]


def test_plain_sql_without_keys_is_spread(spark, con, monkeypatch):
    spec, tables = registry.ALL["w_i10"], registry.tables_of(spark, SF, registry.ALL["w_i10"])
    customers, suppliers = (tables[t].count() for t in ("customer", "supplier"))
    spread = registry.baselines.dealt(spec, tables, 100)
    assert spread["customer"].rdd.getNumPartitions() == customers * suppliers // 100 + 1
    same(registry.baselines.sql_count(spark, lambda name: registry.specs.sql_of(spec, name), spread), con, registry.oracle_sql()["b_sql_i10"])
    assert registry.baselines.dealt(registry.ALL["w_fq3"], tables, 100) is tables
