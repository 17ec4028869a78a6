"""Benchmark items without an id."""

import duckdb

from livejoin.llm import decontam, registry


def test_items_of_null_id_cover_text(spark):
    words = lambda a, n: " ".join(f"w{k}" for k in range(a, a + n))
    docs = [(1, "x " + words(0, 14) + " y"), (2, "clean"), (3, words(50, 12)), (4, words(0, 40))]
    items = [(None, words(0, 12)), (None, words(20, 11)), (7, words(50, 12)), (None, words(50, 12)), (None, None)]
    a, b = spark.createDataFrame(docs, "doc_id long, text string"), spark.createDataFrame(items, "item_id long, text string")
    con = duckdb.connect()
    for name, columns, rows in (("documents", "doc_id bigint, text varchar", docs), ("benchmark", "item_id bigint, text varchar", items)):
        con.execute(f"create table {name} ({columns})")
        con.executemany(f"insert into {name} values (?, ?)", rows)
    cursor = con.execute(registry.oracle_sql()["op2_decontamination"])
    names = [d[0] for d in cursor.description]
    want = sorted(cursor.fetchall())
    for size in (decontam.BLOCK_BYTES, 200):
        found = decontam.contamination(a, b, block_bytes=size)
        assert sorted(map(tuple, decontam.digest(found).select(*names).collect())) == want
        assert {r.doc_id for r in decontam.drop_contaminated(a, found).collect()} == {2}
    assert {r[0]: r[names.index("n_hit")] for r in want} == {1: 12, 2: 0, 3: 12, 4: 23}
