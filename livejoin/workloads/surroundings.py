"""The operators around the method, each on a given table, with its plain SQL."""

from __future__ import annotations

from collections.abc import Callable
from functools import partial, reduce

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from livejoin.functions.columns import cosine, geometric_mean, within
from livejoin.operators.state import materialise, scratch
from livejoin.sources.tables import read, table, write
from livejoin.streaming import windows

Load = Callable[[str], DataFrame]
R = partial(F.round, scale=4)
PIECE = 1_000_000  # rows that are broadcast at once


def _round_trip(fmt: str, name: str, columns: list[str], t: Load) -> DataFrame:
    df = t(name).select(*columns)
    path = scratch(df.sparkSession)
    write(df, path, fmt)
    return read(df.sparkSession, path, fmt, df.schema)


def _partitioned(t: Load) -> DataFrame:
    df = t("orders").select("o_orderkey", "o_orderstatus")
    path = scratch(df.sparkSession)
    write(df, path, "parquet", ("o_orderstatus",))
    return read(df.sparkSession, path, "parquet", df.schema).where("o_orderstatus = 'F'")


def _joined(how: str, hint: str | None, t: Load) -> DataFrame:
    o, line = t("orders").select("o_orderkey", "o_custkey"), t("lineitem").select("l_orderkey", "l_partkey", "l_quantity")
    right = line.hint(hint) if hint else line
    return o.join(right, F.col("o_orderkey") == F.col("l_orderkey"), how)


def _broadcast(t: Load) -> DataFrame:
    """The smaller side is sent to all workers.  Where it has more than PIECE rows, it goes in pieces by key: each is
    joined with the other side's rows of its keys and written down before the next is sent."""
    o, line = t("orders").select("o_orderkey", "o_custkey"), t("lineitem").select("l_orderkey", "l_partkey", "l_quantity")
    orders, lines = o.count(), line.count()
    pieces = -(-min(orders, lines) // PIECE)

    def joined(k: int) -> DataFrame:
        a, b = (df if pieces <= 1 else df.where(F.pmod(F.xxhash64(key), F.lit(pieces)) == k) for df, key in ((o, "o_orderkey"), (line, "l_orderkey")))
        return (F.broadcast(a).join(b, F.col("o_orderkey") == F.col("l_orderkey")) if orders <= lines else a.join(F.broadcast(b), F.col("o_orderkey") == F.col("l_orderkey"))).select(*o.columns, *line.columns)

    return joined(0) if pieces <= 1 else reduce(DataFrame.unionByName, [materialise(joined(k)) for k in range(pieces)])


def _outer(how: str, t: Load) -> DataFrame:
    c, o = t("customer").select("c_custkey"), t("orders").where("o_totalprice > 300000").select("o_orderkey", "o_custkey")
    return c.join(o, F.col("c_custkey") == F.col("o_custkey"), how)


def _asof(t: Load) -> DataFrame:
    """Each large purchase with the latest earlier small one of its user: one sort of both, no pairs."""
    e = t("events").select("user_id", "event_id", "ts", "value")
    before = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(Window.unboundedPreceding, -1)
    return e.withColumn("prev_id", F.last(F.when(F.col("value") < 50, F.col("event_id")), ignorenulls=True).over(before)).where("value > 150").select("event_id", "prev_id")


def _window(make: Callable[[], Column], t: Load) -> DataFrame:
    return t("events").select("event_id", make().alias("v"))


def _by_user():
    return Window.partitionBy("user_id").orderBy("ts", "event_id")


_U = "OVER (PARTITION BY user_id ORDER BY ts, event_id"


def _event_time(t: Load) -> DataFrame:
    return windows.with_event_time(t("events"))


def _shown_window(df: DataFrame) -> DataFrame:
    return df.withColumn("start", F.date_format("window.start", "yyyy-MM-dd HH:mm:ss")).drop("window")


def _sessions(t: Load) -> DataFrame:
    return windows.sessions(_event_time(t)).select("user_id", F.date_format("session_window.start", "yyyy-MM-dd HH:mm:ss").alias("start"), "n")


def _lateral(t: Load) -> DataFrame:
    n, c = t("nation").select("n_nationkey"), t("customer")
    top = c.where(F.col("c_nationkey") == F.col("n_nationkey").outer()).orderBy(F.desc("c_acctbal"), "c_custkey").limit(2).select("c_custkey")
    return n.lateralJoin(top)


def _pandas_udf(t: Load) -> DataFrame:
    close = within(50.0)
    return t("part").where(close(F.col("p_retailprice"), F.lit(1000.0))).select("p_partkey")


def _udaf(t: Load) -> DataFrame:
    return t("lineitem").groupBy("l_linestatus").agg(geometric_mean()("l_quantity").alias("g")).select("l_linestatus", R("g").alias("g"))


def _udtf(t: Load) -> DataFrame:
    class Words:
        def eval(self, text: str):
            for k, w in enumerate((text or "").split()):
                yield k, w

    spark = t("part").sparkSession
    spark.udtf.register("livejoin_words", F.udtf(Words, returnType="k int, word string"))
    t("part").createOrReplaceTempView("livejoin_part")
    return spark.sql("SELECT p_partkey, k, word FROM livejoin_part, LATERAL livejoin_words(p_name)")


def _early_stop(t: Load) -> DataFrame:
    """For each part of one slice the lines of the other with a lower price, from sorted groups: two pointers
    in an Arrow co-group stop at the first failure."""
    import pyarrow as pa

    def walk(left: pa.Table, right: pa.Table) -> pa.Table:
        a = sorted(zip(left["a"].to_pylist(), left["ida"].to_pylist(), strict=True))
        b = sorted(zip(right["d"].to_pylist(), right["idd"].to_pylist(), strict=True))
        rows, at = [], 0
        for price, k in a:
            while at < len(b) and b[at][0] <= price:
                at += 1
            rows += [(k, x) for _, x in b[at:]]
        return pa.table({"ida": pa.array([r[0] for r in rows], pa.int64()), "idd": pa.array([r[1] for r in rows], pa.int64())})

    line = t("lineitem")
    r = line.where("l_linenumber = 1").selectExpr("l_suppkey AS k", "l_extendedprice AS a", "l_orderkey AS ida")
    s = line.where("l_linenumber = 2").selectExpr("l_suppkey AS k", "l_extendedprice AS d", "l_orderkey AS idd")
    return r.groupBy("k").cogroup(s.groupBy("k")).applyInArrow(walk, "ida long, idd long")


def _cosine(t: Load) -> DataFrame:
    e = t("embeddings")
    first = F.broadcast(e.where("vec_id = 0").select(F.col("embedding").alias("q")))  # one row
    return e.crossJoin(first).select("vec_id", F.round(cosine(F.col("embedding"), F.col("q")), 4).alias("similarity"))


def _set(op: str, t: Load) -> DataFrame:
    a, b = t("customer").select(F.col("c_nationkey").alias("k")), t("supplier").select(F.col("s_nationkey").alias("k"))
    return {"union": lambda: a.union(b), "union_distinct": lambda: a.union(b).distinct(), "intersect": lambda: a.intersect(b), "intersect_all": lambda: a.intersectAll(b), "except": lambda: a.subtract(b), "except_all": lambda: a.exceptAll(b)}[op]()


def _observed(t: Load) -> DataFrame:
    """Counters of data quality over a table: rows, nulls and values that are no number."""
    v = F.col("value")
    return t("events").agg(F.count(F.lit(1)).alias("n"), F.count_if(v.isNull()).alias("nulls"), F.count_if(F.isnan(v)).alias("nans"), F.count_if(v < 0).alias("negative"))


def _sql_twin(t: Load) -> DataFrame:
    t("orders").createOrReplaceTempView("livejoin_orders")
    return t("orders").sparkSession.sql("SELECT o_orderpriority, count(*) AS n FROM livejoin_orders GROUP BY o_orderpriority HAVING count(*) > 10")


_E, _L, _O = "FROM events", "FROM lineitem", "FROM orders"
OPS: dict[str, tuple[Callable[[Load], DataFrame], str | None]] = {
    "op_scan_pruned": (lambda t: t("lineitem").where("l_shipdate >= TIMESTAMP_NTZ '1998-01-01' AND l_quantity < 5").select("l_orderkey", "l_quantity"), f"SELECT l_orderkey, l_quantity {_L} WHERE l_shipdate >= TIMESTAMP '1998-01-01' AND l_quantity < 5"),
    "op_csv": (partial(_round_trip, "csv", "nation", ["n_nationkey", "n_name"]), "SELECT n_nationkey, n_name FROM nation"),
    "op_json": (partial(_round_trip, "json", "events", ["event_id", "event_type", "value"]), f"SELECT event_id, event_type, value {_E}"),
    "op_orc": (partial(_round_trip, "orc", "supplier", ["s_suppkey", "s_name", "s_acctbal"]), "SELECT s_suppkey, s_name, s_acctbal FROM supplier"),
    "op_text": (partial(_round_trip, "text", "nation", ["n_name"]), "SELECT n_name FROM nation"),
    "op_partitioned": (_partitioned, f"SELECT o_orderkey, o_orderstatus {_O} WHERE o_orderstatus = 'F'"),
    "op_project_case": (lambda t: t("part").select("p_partkey", F.when(F.col("p_size") < 10, "small").when(F.col("p_size").between(10, 30), "middle").otherwise("large").alias("class")), "SELECT p_partkey, CASE WHEN p_size < 10 THEN 'small' WHEN p_size BETWEEN 10 AND 30 THEN 'middle' ELSE 'large' END AS class FROM part"),
    "op_filter_like": (lambda t: t("part").where(F.col("p_name").like("%red%") | F.col("p_brand").isin("Brand#1", "Brand#2")).select("p_partkey"), "SELECT p_partkey FROM part WHERE p_name LIKE '%red%' OR p_brand IN ('Brand#1', 'Brand#2')"),
    "op_filter_rlike": (lambda t: t("customer").where(F.col("c_name").rlike("7$")).select("c_custkey"), "SELECT c_custkey FROM customer WHERE regexp_matches(c_name, '7$')"),
    "op_join_broadcast": (_broadcast, f"SELECT o_orderkey, o_custkey, l_orderkey, l_partkey, l_quantity {_O} JOIN lineitem ON o_orderkey = l_orderkey"),
    "op_join_hash": (partial(_joined, "inner", "shuffle_hash"), f"SELECT o_orderkey, o_custkey, l_orderkey, l_partkey, l_quantity {_O} JOIN lineitem ON o_orderkey = l_orderkey"),
    "op_join_merge": (partial(_joined, "inner", "merge"), f"SELECT o_orderkey, o_custkey, l_orderkey, l_partkey, l_quantity {_O} JOIN lineitem ON o_orderkey = l_orderkey"),
    "op_join_semi": (partial(_joined, "left_semi", None), f"SELECT o_orderkey, o_custkey {_O} WHERE EXISTS (SELECT 1 FROM lineitem WHERE o_orderkey = l_orderkey)"),
    "op_join_anti": (partial(_joined, "left_anti", None), f"SELECT o_orderkey, o_custkey {_O} WHERE NOT EXISTS (SELECT 1 FROM lineitem WHERE o_orderkey = l_orderkey)"),
    **{f"op_join_{n}": (partial(_outer, h), f"SELECT c_custkey, o_orderkey, o_custkey FROM customer {h.upper()} JOIN (SELECT * FROM orders WHERE o_totalprice > 300000) o ON c_custkey = o_custkey") for n, h in (("left", "left"), ("right", "right"), ("full", "full"))},
    "op_join_cross": (lambda t: t("region").crossJoin(t("nation").select("n_nationkey")).select("r_regionkey", "n_nationkey"), "SELECT r_regionkey, n_nationkey FROM region, nation"),
    "op_join_self": (lambda t: t("nation").alias("a").join(t("nation").alias("b"), F.expr("a.n_regionkey = b.n_regionkey AND a.n_nationkey < b.n_nationkey")).select(F.col("a.n_nationkey").alias("x"), F.col("b.n_nationkey").alias("y")), "SELECT a.n_nationkey AS x, b.n_nationkey AS y FROM nation a JOIN nation b ON a.n_regionkey = b.n_regionkey AND a.n_nationkey < b.n_nationkey"),
    "op_join_interval": (lambda t: windows.interval_join(t("events"), t("events")).select("id1", "id2"), "SELECT a.event_id AS id1, b.event_id AS id2 FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts > a.ts AND b.ts < a.ts + INTERVAL 1 HOUR"),
    "op_join_lateral": (_lateral, "SELECT n_nationkey, c_custkey FROM nation, LATERAL (SELECT c_custkey FROM customer WHERE c_nationkey = n_nationkey ORDER BY c_acctbal DESC, c_custkey LIMIT 2) x"),
    "op_asof_join": (_asof, f"SELECT event_id, prev_id FROM (SELECT event_id, value, last_value(CASE WHEN value < 50 THEN event_id END IGNORE NULLS) {_U} ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) AS prev_id {_E}) q WHERE value > 150"),
    "op_agg_basic": (lambda t: t("lineitem").groupBy("l_returnflag").agg(F.count(F.lit(1)).alias("n"), F.min("l_quantity").alias("lo"), F.max("l_quantity").alias("hi"), R(F.avg("l_quantity")).alias("mean"), R(F.stddev("l_quantity")).alias("sd"), R(F.variance("l_quantity")).alias("var")).where("n > 1"), f"SELECT l_returnflag, count(*) AS n, min(l_quantity) AS lo, max(l_quantity) AS hi, round(avg(l_quantity), 4) AS mean, round(stddev(l_quantity), 4) AS sd, round(variance(l_quantity), 4) AS var {_L} GROUP BY l_returnflag HAVING count(*) > 1"),
    "op_agg_distinct": (lambda t: t("lineitem").groupBy("l_linestatus").agg(F.count_distinct("l_partkey").alias("parts"), F.bool_and(F.col("l_quantity") > 0).alias("all_pos"), F.bool_or(F.col("l_quantity") > 49).alias("some_big"), F.count_if(F.col("l_tax") > 0.05).alias("taxed"), F.max_by("l_orderkey", F.struct("l_extendedprice", "l_orderkey")).alias("dearest")), f"SELECT l_linestatus, count(DISTINCT l_partkey) AS parts, bool_and(l_quantity > 0) AS all_pos, bool_or(l_quantity > 49) AS some_big, CAST(count_if(l_tax > 0.05) AS BIGINT) AS taxed, arg_max(l_orderkey, (l_extendedprice, l_orderkey)) AS dearest {_L} GROUP BY l_linestatus"),
    "op_agg_approx": (lambda t: t("events").agg(F.approx_count_distinct("user_id").alias("users"), F.percentile_approx("value", 0.5).alias("median")), None),
    "op_agg_percentile": (lambda t: t("events").groupBy("event_type").agg(R(F.percentile("value", 0.5)).alias("median")), f"SELECT event_type, round(quantile_cont(value, 0.5), 4) AS median {_E} GROUP BY event_type"),
    "op_agg_collect": (lambda t: t("nation").groupBy("n_regionkey").agg(F.array_join(F.sort_array(F.collect_list("n_name")), ",").alias("names"), F.size(F.collect_set("n_name")).cast("long").alias("n")), "SELECT n_regionkey, string_agg(n_name, ',' ORDER BY n_name) AS names, count(DISTINCT n_name) AS n FROM nation GROUP BY n_regionkey"),
    "op_rollup": (lambda t: t("part").rollup("p_brand", "p_size").agg(F.count(F.lit(1)).alias("n"), F.grouping_id().cast("long").alias("level")), "SELECT p_brand, p_size, count(*) AS n, CAST(grouping(p_brand, p_size) AS BIGINT) AS level FROM part GROUP BY ROLLUP (p_brand, p_size)"),
    "op_cube": (lambda t: t("part").cube("p_brand", "p_type").agg(F.count(F.lit(1)).alias("n")), "SELECT p_brand, p_type, count(*) AS n FROM part GROUP BY CUBE (p_brand, p_type)"),
    "op_grouping_sets": (lambda t: t("part").groupingSets([["p_brand"], ["p_type"]], "p_brand", "p_type").agg(F.count(F.lit(1)).alias("n")), "SELECT p_brand, p_type, count(*) AS n FROM part GROUP BY GROUPING SETS ((p_brand), (p_type))"),
    "op_pivot": (lambda t: t("orders").groupBy("o_orderpriority").pivot("o_orderstatus", ["F", "O"]).agg(F.count(F.lit(1))).fillna(0), f"SELECT o_orderpriority, count(*) FILTER (WHERE o_orderstatus = 'F') AS \"F\", count(*) FILTER (WHERE o_orderstatus = 'O') AS \"O\" {_O} GROUP BY o_orderpriority"),
    **{f"op_window_{n}": (partial(_window, c), f"SELECT event_id, CAST({s} AS {k}) AS v {_E}") for n, c, s, k in (
        ("row_number", lambda: F.row_number().over(_by_user()), f"row_number() {_U})", "INTEGER"), ("rank", lambda: F.rank().over(Window.partitionBy("user_id").orderBy("event_type")), "rank() OVER (PARTITION BY user_id ORDER BY event_type)", "INTEGER"),
        ("dense_rank", lambda: F.dense_rank().over(Window.partitionBy("user_id").orderBy("event_type")), "dense_rank() OVER (PARTITION BY user_id ORDER BY event_type)", "INTEGER"), ("ntile", lambda: F.ntile(4).over(_by_user()), f"ntile(4) {_U})", "INTEGER"),
        ("percent_rank", lambda: R(F.percent_rank().over(_by_user())), f"round(percent_rank() {_U}), 4)", "DOUBLE"), ("lag", lambda: F.lag("event_id").over(_by_user()), f"lag(event_id) {_U})", "BIGINT"), ("lead", lambda: F.lead("event_id").over(_by_user()), f"lead(event_id) {_U})", "BIGINT"),
        ("first", lambda: F.first("event_id").over(_by_user()), f"first_value(event_id) {_U})", "BIGINT"), ("running", lambda: R(F.sum(F.col("value").cast("decimal(18,2)")).over(_by_user().rowsBetween(Window.unboundedPreceding, 0)).cast("double")), f"round(CAST(sum(CAST(value AS DECIMAL(18,2))) {_U} ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW) AS DOUBLE), 4)", "DOUBLE"),
        ("sliding", lambda: F.max("value").over(_by_user().rowsBetween(-2, 0)), f"max(value) {_U} ROWS BETWEEN 2 PRECEDING AND CURRENT ROW)", "DOUBLE"),
        ("range", lambda: F.count(F.lit(1)).over(Window.partitionBy("user_id").orderBy("value").rangeBetween(-10, 0)), "count(*) OVER (PARTITION BY user_id ORDER BY value RANGE BETWEEN 10 PRECEDING AND CURRENT ROW)", "BIGINT"),
    )},
    "op_top_k": (lambda t: t("orders").orderBy(F.desc("o_totalprice"), "o_orderkey").limit(10).select("o_orderkey"), f"SELECT o_orderkey {_O} ORDER BY o_totalprice DESC, o_orderkey LIMIT 10"),
    "op_offset": (lambda t: t("orders").orderBy("o_orderkey").offset(5).limit(5).select("o_orderkey"), f"SELECT o_orderkey {_O} ORDER BY o_orderkey LIMIT 5 OFFSET 5"),
    "op_sort_within": (lambda t: t("orders").repartition("o_custkey").sortWithinPartitions("o_custkey", "o_orderkey").select("o_custkey", "o_orderkey"), f"SELECT o_custkey, o_orderkey {_O}"),
    **{f"op_set_{n}": (partial(_set, n), f"SELECT c_nationkey AS k FROM customer {s} SELECT s_nationkey FROM supplier") for n, s in (("union", "UNION ALL"), ("union_distinct", "UNION"), ("intersect", "INTERSECT"), ("intersect_all", "INTERSECT ALL"), ("except", "EXCEPT"), ("except_all", "EXCEPT ALL"))},
    "op_string": (lambda t: t("part").select("p_partkey", F.upper("p_name").alias("u"), F.substring("p_name", 2, 3).alias("s"), F.concat_ws("-", "p_brand", "p_type").alias("c"), F.length("p_name").alias("n"), F.levenshtein("p_name", "p_type").alias("d"), F.split("p_name", " ")[0].alias("w"), F.regexp_extract("p_brand", r"#(\d+)", 1).alias("b")), r"SELECT p_partkey, upper(p_name) AS u, substring(p_name, 2, 3) AS s, p_brand || '-' || p_type AS c, CAST(length(p_name) AS INTEGER) AS n, CAST(levenshtein(p_name, p_type) AS INTEGER) AS d, string_split(p_name, ' ')[1] AS w, regexp_extract(p_brand, '#(\d+)', 1) AS b FROM part"),
    "op_date": (lambda t: t("orders").select("o_orderkey", F.year("o_orderdate").alias("y"), F.month("o_orderdate").alias("m"), F.date_format("o_orderdate", "yyyy-MM").alias("ym"), F.datediff(F.lit("1999-01-01").cast("date"), F.col("o_orderdate").cast("date")).alias("days"), F.date_format(F.expr("o_orderdate + INTERVAL 1 DAY"), "yyyy-MM-dd").alias("next")), f"SELECT o_orderkey, CAST(year(o_orderdate) AS INTEGER) AS y, CAST(month(o_orderdate) AS INTEGER) AS m, strftime(o_orderdate, '%Y-%m') AS ym, CAST(date_diff('day', CAST(o_orderdate AS DATE), DATE '1999-01-01') AS INTEGER) AS days, strftime(o_orderdate + INTERVAL 1 DAY, '%Y-%m-%d') AS next {_O}"),
    "op_math": (lambda t: t("supplier").select("s_suppkey", F.floor("s_acctbal").alias("f"), F.abs("s_acctbal").alias("a"), R(F.log(F.abs("s_acctbal") + 1)).alias("l"), F.pmod("s_suppkey", F.lit(7)).alias("m"), R(F.pow(F.lit(1.01), F.col("s_suppkey") % 10)).alias("p")), "SELECT s_suppkey, CAST(floor(s_acctbal) AS BIGINT) AS f, abs(s_acctbal) AS a, round(ln(abs(s_acctbal) + 1), 4) AS l, s_suppkey % 7 AS m, round(pow(1.01, s_suppkey % 10), 4) AS p FROM supplier"),
    "op_array": (lambda t: t("embeddings").select("vec_id", F.size("embedding").alias("n"), F.element_at("embedding", 1).cast("double").alias("first"), F.array_max("embedding").cast("double").alias("top")), "SELECT vec_id, CAST(len(embedding) AS INTEGER) AS n, CAST(embedding[1] AS DOUBLE) AS first, CAST(list_max(embedding) AS DOUBLE) AS top FROM embeddings"),
    "op_array_cosine": (_cosine, "SELECT vec_id, round(list_cosine_similarity(CAST(embedding AS DOUBLE[]), (SELECT CAST(embedding AS DOUBLE[]) FROM embeddings WHERE vec_id = 0)), 4) AS similarity FROM embeddings"),
    "op_json_field": (lambda t: t("events").select("event_id", F.get_json_object("props", "$.k").alias("k"), F.size(F.json_object_keys("props")).cast("long").alias("n")), f"SELECT event_id, props->>'$.k' AS k, CAST(len(json_keys(props)) AS BIGINT) AS n {_E}"),
    "op_hash_order": (lambda t: t("orders").orderBy(F.xxhash64("o_orderkey")).select("o_orderkey"), f"SELECT o_orderkey {_O}"),
    "op_tumbling": (lambda t: _shown_window(windows.tumbling(_event_time(t))).select("event_type", "start", "n"), f"SELECT event_type, strftime(time_bucket(INTERVAL 1 DAY, ts), '%Y-%m-%d %H:%M:%S') AS start, count(*) AS n {_E} GROUP BY 1, 2"),
    "op_sliding": (lambda t: _shown_window(windows.sliding(_event_time(t))).groupBy("event_type").agg(F.sum("n").alias("n")), f"SELECT event_type, CAST(4 * count(*) AS BIGINT) AS n {_E} GROUP BY 1"),
    "op_session": (_sessions, f"WITH g AS (SELECT *, CASE WHEN ts <= lag(ts) OVER (PARTITION BY user_id ORDER BY ts) + INTERVAL 1 HOUR THEN 0 ELSE 1 END AS f {_E}), s AS (SELECT *, sum(f) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS k FROM g) SELECT user_id, strftime(min(ts), '%Y-%m-%d %H:%M:%S') AS start, count(*) AS n FROM s GROUP BY user_id, k"),
    "op_dedup": (lambda t: windows.deduplicated(t("events").select("user_id", "event_type"), ["user_id", "event_type"]), f"SELECT DISTINCT user_id, event_type {_E}"),
    "op_pandas_udf": (_pandas_udf, "SELECT p_partkey FROM part WHERE abs(p_retailprice - 1000) <= 50"),
    "op_udaf": (_udaf, f"SELECT l_linestatus, round(exp(avg(ln(l_quantity))), 4) AS g {_L} GROUP BY l_linestatus"),
    "op_udtf": (_udtf, "SELECT p_partkey, CAST(k - 1 AS INTEGER) AS k, w[k] AS word FROM (SELECT p_partkey, w, unnest(range(1, len(w) + 1)) AS k FROM (SELECT p_partkey, string_split(p_name, ' ') AS w FROM part))"),
    "op_sorted_lookup": (_early_stop, "SELECT r.l_orderkey AS ida, s.l_orderkey AS idd FROM lineitem r JOIN lineitem s ON r.l_suppkey = s.l_suppkey AND r.l_extendedprice < s.l_extendedprice WHERE r.l_linenumber = 1 AND s.l_linenumber = 2"),
    "op_quality_counters": (_observed, f"SELECT count(*) AS n, CAST(count_if(value IS NULL) AS BIGINT) AS nulls, CAST(count_if(isnan(value)) AS BIGINT) AS nans, CAST(count_if(value < 0) AS BIGINT) AS negative {_E}"),
    "op_sql_having": (_sql_twin, f"SELECT o_orderpriority, count(*) AS n {_O} GROUP BY o_orderpriority HAVING count(*) > 10"),
}


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    def bound(make):
        return lambda spark, sf_dir: make(partial(table, spark, sf_dir))

    return {name: bound(make) for name, (make, _) in OPS.items()}


def oracle_sql() -> dict[str, str]:
    return {name: sql for name, (_, sql) in OPS.items() if sql}
