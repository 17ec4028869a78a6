"""Every workload, method, baseline and measure as a query, with its plain SQL."""

from __future__ import annotations

from collections.abc import Callable
from functools import partial

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from livejoin.operators import algebra, baselines, ineq, listing, metrics
from livejoin.operators.algebra import PREFIX, SUM, W
from livejoin.operators.reduct import needed
from livejoin.operators.rep import LiveRep, Projected, Recomputed, live, present
from livejoin.operators.state import materialise, scratch
from livejoin.plans import hypergraph
from livejoin.plans.model import Atom, Measure, QuerySpec
from livejoin.sources.tables import table
from livejoin.sources.updates import base_sql, final_sql, split
from livejoin.workloads import specs

Query = Callable[[SparkSession, str], DataFrame]


def tables_of(spark: SparkSession, sf_dir: str, spec: QuerySpec) -> dict[str, DataFrame]:
    return {t: table(spark, sf_dir, t) for t in spec.tables}


def split_tables(spark: SparkSession, sf_dir: str, spec: QuerySpec) -> tuple[dict[str, DataFrame], dict[str, DataFrame]]:
    """(base, update) of each table; tables without an update are left out of the second."""
    base, update = {}, {}
    for name, df in tables_of(spark, sf_dir, spec).items():
        base[name], change = split(df, name)
        if name not in ("nation", "region"):
            update[name] = change
    return base, update


def _shown(rep: LiveRep | Projected | Recomputed) -> DataFrame:
    """The whole answer for readers."""
    return present(rep.result(shown=True) if isinstance(rep, LiveRep) else rep.result(), rep.spec.out)


def _enumerated(spec: QuerySpec, spark: SparkSession, sf_dir: str) -> DataFrame:
    return _shown(live(spark, spec, tables_of(spark, sf_dir, spec), on_cyclic="recompute"))


def _updated(spec: QuerySpec, spark: SparkSession, sf_dir: str) -> DataFrame:
    base, update = split_tables(spark, sf_dir, spec)
    rep = live(spark, spec, base, on_cyclic="recompute")
    rep.update(update)
    return _shown(rep)


def _changed(spec: QuerySpec, spark: SparkSession, sf_dir: str) -> DataFrame:
    base, update = split_tables(spark, sf_dir, spec)
    rep = live(spark, spec, base)
    rep.update(update)
    return present(rep.delta(), spec.out).select(*spec.out, "cnt")


def _counted(spec: QuerySpec, spark: SparkSession, sf_dir: str) -> DataFrame:
    return LiveRep.create(spark, spec, tables_of(spark, sf_dir, spec)).count()


def _counted_after(spec: QuerySpec, spark: SparkSession, sf_dir: str) -> DataFrame:
    """The summed weight after an update, without listing."""
    base, update = split_tables(spark, sf_dir, spec)
    return LiveRep.create(spark, spec, base).update(update).count()


def _built_by_update(spec: QuerySpec, spark: SparkSession, sf_dir: str) -> DataFrame:
    tables = tables_of(spark, sf_dir, spec)
    return present(LiveRep.empty(spark, spec, tables).update(tables).result(), spec.out)


def _stored(spec: QuerySpec, spark: SparkSession, sf_dir: str) -> DataFrame:
    """Base and update through a state log, compacted, then restored and listed."""
    base, update = split_tables(spark, sf_dir, spec)
    store = scratch(spark)
    LiveRep.create(spark, spec, base, store=store).update(update, batch=1).update(update, batch=1).compact()
    return present(LiveRep.restore(spark, spec, base, store).result(), spec.out)


ALL = specs.every()
WHOLE = specs.whole()
AVERAGES = {"w_h1": ("qty", "price", "disc"), "w_d7": ("qty", "price", "disc", "tax")}


def _tops() -> dict[str, tuple[Callable[[DataFrame], DataFrame], str]]:
    """What aggregate workloads do with the engine's answer, and the SQL of it over {q}, the plain join."""
    rounded = lambda c: F.round(c, 6)
    out = {
        "w_h4": (lambda a: a.groupBy("prio").agg(F.count(F.lit(1)).alias("orders")), "SELECT prio, count(*) AS orders FROM ({q}) q GROUP BY prio"),
        "w_h9": (
            lambda a: a.groupBy("nname", "yr").agg(rounded(F.sum(F.col("revenue") - F.col("retail") * F.col("qty") / 10)).alias("profit")),
            "SELECT nname, yr, round(sum(revenue - retail * qty / 10), 6) AS profit FROM ({q}) q GROUP BY nname, yr",
        ),
        "w_h13": (lambda a: a.groupBy(F.col("cnt").alias("orders")).agg(F.count(F.lit(1)).alias("customers")), "SELECT cnt AS orders, count(*) AS customers FROM ({q}) q GROUP BY cnt"),
        "w_h16": (lambda a: a.groupBy("brand", "type", "size").agg(F.count(F.lit(1)).alias("suppliers")), "SELECT brand, type, size, count(*) AS suppliers FROM ({q}) q GROUP BY brand, type, size"),
        "w_h18": (lambda a: a.where("qty > 250"), "SELECT * FROM ({q}) q WHERE qty > 250"),
        "w_d22": (
            lambda a: a.rollup("brand", "type", "size").agg(rounded(F.sum("qty") / F.sum("cnt")).alias("avg_qty"), F.grouping_id().cast("long").alias("level")),
            "SELECT brand, type, size, round(sum(qty) / sum(cnt), 6) AS avg_qty, CAST(grouping(brand, type, size) AS BIGINT) AS level FROM ({q}) q GROUP BY ROLLUP (brand, type, size)",
        ),
    }
    for name, columns in AVERAGES.items():
        averages = ", ".join(f"round({c} / cnt, 6) AS avg_{c}" for c in columns)
        out[name] = (lambda a, columns=columns: a.select("*", *[rounded(F.col(c) / F.col("cnt")).alias(f"avg_{c}") for c in columns]), f"SELECT *, {averages} FROM ({{q}}) q")
    return out


TOPS = _tops()


def _topped(name: str, spark: SparkSession, sf_dir: str) -> DataFrame:
    return TOPS[name][0](_enumerated(ALL[name], spark, sf_dir))


def _nested(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Orders with a large quantity, from two live representations: quantities by order, then the join that
    takes only those orders."""
    big = ALL["w_h18"]
    line = next(a for a in big.atoms if a.alias == "lineitem")
    inner = QuerySpec("w_h18_inner", (line,), ("ok",), (), big.measures)
    tables = tables_of(spark, sf_dir, big)
    rep = LiveRep.create(spark, inner, tables)
    keys = materialise(rep.result().where(F.col(SUM + "qty") > 250).select(F.col("ok").alias("o_orderkey")))
    outer = LiveRep.create(spark, big, {**tables, "orders": tables["orders"].join(keys, "o_orderkey", "left_semi").select(*tables["orders"].columns)})
    return present(outer.result(), big.out)


def _span(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The whole pattern within a day: the answers of the stepwise query that also fit the span."""
    step = _enumerated(ALL["w_fraud_step"], spark, sf_dir)
    return step.where("ts3 < ts1 + INTERVAL 1 DAY")


def _contains(name: str, spark: SparkSession, sf_dir: str, part: str = "ck % 7 = 0") -> DataFrame:
    """Membership of the answers in `part` and of these with one variable moved.  Both are sets; a moved answer that is
    found and in `part` is one of the first, so no row is compared with the others."""
    spec = ALL[name]
    rep = LiveRep.create(spark, spec, tables_of(spark, sf_dir, spec))
    rows = rep.result().select(*spec.out).where(part)
    moved = rep.contains(rows.withColumn("ck", F.col("ck") + 1)).where(~(F.col("found") & F.expr(part)))
    return rep.contains(rows).unionByName(moved).select(*spec.out, "found", "weight")


def _first_answers(spec: QuerySpec, spark: SparkSession, sf_dir: str, n: int = 10) -> DataFrame:
    """The first `n` answers with their weights, as an iterator gives them, which is then left."""
    rep = LiveRep.create(spark, spec, tables_of(spark, sf_dir, spec))
    rows = []
    kinds = dict(rep.result().dtypes)
    for row in rep.iterate():
        rows.append((*[row[v] for v in spec.out], row[W]))
        if len(rows) == n:
            break
    return spark.createDataFrame(rows, ", ".join(f"{v} {kinds[v]}" for v in spec.out) + ", cnt long")


def _limited(spec: QuerySpec, spark: SparkSession, sf_dir: str) -> DataFrame:
    """Numbers of those of the first ten answers that differ and are answers of the plain join."""
    first = _first_answers(spec, spark, sf_dir).distinct()
    plain = present(baselines.recompute(spec, tables_of(spark, sf_dir, spec)), spec.out)
    found = first.join(plain.select(*first.columns), first.columns, "left_semi").count()
    return spark.createDataFrame([(k,) for k in range(found)], "n int")


def _classes(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = [hypergraph.classify(s) for s in ALL.values()]
    return spark.createDataFrame([(r.name, r.acyclic, r.free_connex, r.q_hierarchical, r.simple, r.inequalities_per_edge, r.engine) for r in rows], "name string, acyclic boolean, free_connex boolean, q_hierarchical boolean, simple boolean, edge_inequalities int, engine string")


# Expected classes, worked out by hand: (acyclic, free-connex, q-hierarchical, inequalities per edge).
CLASSES = {
    "w_fq1": (1, 1, 0, 0), "w_fq2": (1, 1, 0, 0), "w_fq3": (1, 1, 1, 0), "w_fq4": (1, 1, 0, 0), "w_fq5": (1, 1, 0, 0), "w_fqx": (1, 1, 1, 0),
    "w_h1": (1, 1, 1, 0), "w_h3": (1, 1, 0, 0), "w_h4": (1, 1, 1, 0), "w_h6": (1, 1, 1, 0), "w_h9": (1, 0, 0, 0), "w_h12": (1, 1, 0, 0), "w_h13": (1, 1, 1, 0), "w_h16": (1, 0, 0, 0), "w_h18": (1, 1, 0, 0),
    "w_d3": (1, 0, 0, 0), "w_d7": (1, 1, 0, 0), "w_d19": (1, 1, 0, 0), "w_d22": (1, 1, 0, 0), "w_cyc": (0, 0, 0, 0), "w_tri": (0, 0, 0, 0), "w_mm": (1, 0, 0, 0),
    "w_i1": (1, 1, 0, 1), "w_i2": (1, 1, 0, 1), "w_i3": (1, 1, 0, 1), "w_i4": (1, 1, 0, 1), "w_i5": (1, 1, 0, 1), "w_i6": (1, 1, 0, 1), "w_i7": (1, 0, 0, 1), "w_i8": (1, 0, 0, 1), "w_i9": (1, 1, 0, 2), "w_i10": (1, 1, 0, 1),
    "w_fraud_step": (1, 1, 0, 2), "w_fraud_anchor": (1, 1, 0, 2), "w_fraud_span": (0, 0, 0, 0),
}


def _taken(spec: QuerySpec, atom: Atom) -> str:
    """SQL for whether an atom takes a row of its table."""
    return " AND ".join([f"({atom.where})"] * bool(atom.where) + [f"({atom.vars[v]}) IS NOT NULL" for v in needed(spec, atom)]) or "true"


def _database(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(name, size): the rows that the atoms of each query take from the tables, which the bounds of its class are about.
    Each table is read once."""
    out = None
    for name in sorted({t for s in ALL.values() for t in s.tables}):
        atoms = [(s, a) for s in ALL.values() for a in s.atoms if a.table == name]
        counted = table(spark, sf_dir, name).agg(*[F.expr(f"count_if({_taken(s, a)})").alias(f"c{k}") for k, (s, a) in enumerate(atoms)])
        rows = counted.select(F.explode(F.array(*[F.struct(F.lit(s.name).alias("name"), F.col(f"c{k}").alias("n")) for k, (s, _) in enumerate(atoms)])).alias("r")).select("r.*")
        out = rows if out is None else out.unionByName(rows)
    return out.groupBy("name").agg(F.sum("n").alias("size"))


def _class_query(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Each query's class, and the size of the database that it is asked of."""
    classes = _classes(spark, sf_dir).select("name", "acyclic", "free_connex", "q_hierarchical", "edge_inequalities")
    return _database(spark, sf_dir).join(F.broadcast(classes), "name").select(*classes.columns, "size")


def _class_sql() -> str:
    rows = ", ".join(f"('{k}', {bool(a)}, {bool(c)}, {bool(q)}, {n})" for k, (a, c, q, n) in CLASSES.items())
    counted = lambda s: " + ".join(f"(SELECT count(*) FROM {a.table} WHERE {_taken(s, a)})" for a in s.atoms).replace("TIMESTAMP_NTZ", "TIMESTAMP")
    sizes = " UNION ALL ".join(f"SELECT '{s.name}' AS name, {counted(s)} AS size" for s in ALL.values())
    return f"SELECT t.*, size FROM (VALUES {rows}) t(name, acyclic, free_connex, q_hierarchical, edge_inequalities) JOIN ({sizes}) s USING (name)"


def _baseline(kind: str, name: str, spark: SparkSession, sf_dir: str) -> DataFrame:
    spec = ALL[name]
    tables = tables_of(spark, sf_dir, spec)
    if kind == "recompute":
        rows = baselines.recompute(spec, tables)
    elif kind in ("shuffle_hash", "merge"):
        rows = baselines.pipeline(spec, tables, kind)
    elif kind == "two_pass":
        rows = baselines.two_pass(spec, tables)
    elif kind == "sql":
        return baselines.sql_count(spark, partial(specs.sql_of, spec), baselines.dealt(spec, tables))
    elif kind == "array":
        rows = baselines.ArrayAnswer(spark, spec, tables).result()
    else:
        base, update = split_tables(spark, sf_dir, spec)
        if kind == "event":
            engine = baselines.EventPush(spark, spec, base)
            return present(engine.push(update), spec.out).select(*spec.out, "cnt")
        engine = baselines.FirstOrder(spark, spec, base) if kind == "delta1" else baselines.HigherOrder(spark, spec, base, kind.removeprefix("deltah_"))
        engine.update(update)
        rows = engine.result()
    return present(rows, spec.out)


def _automaton(spark: SparkSession, sf_dir: str) -> DataFrame:
    return baselines.automaton(table(spark, sf_dir, "events"), 50, 150, "1 DAY").withColumn("cnt", F.lit(1).cast("long"))


def _extremes(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Minima and maxima over the derivations, by an update that only adds."""
    spec = EXTREMES
    tables = tables_of(spark, sf_dir, spec)
    base, late = {}, {}
    for name, df in tables.items():
        key = {"lineitem": "l_orderkey", "orders": "o_orderkey"}[name]
        base[name], late[name] = df.where(F.col(key) % 5 != 0), df.where(F.col(key) % 5 == 0)
    return present(LiveRep.create(spark, spec, base).update(late).result(), spec.out)


EXTREMES = QuerySpec(
    "w_extremes", (Atom("orders", "orders", specs.ORDERS), Atom("lineitem", "lineitem", {"ok": "l_orderkey"})), ("ck",), (),
    (Measure("low", "lineitem", specs.PRICE, "min"), Measure("high", "lineitem", specs.PRICE, "max"), Measure("total", "lineitem", specs.PRICE)),
)


def _moments(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Mean and variance of a measure from its first two power sums, which updates can take back."""
    spec = MOMENTS
    base, update = split_tables(spark, sf_dir, spec)
    a = present(LiveRep.create(spark, spec, base).update(update).result(), spec.out)
    mean = F.col("one") / F.col("cnt")
    return a.select("prio", "cnt", F.round(mean, 4).alias("mean"), F.round(F.col("two") / F.col("cnt") - mean * mean, 4).alias("variance"))


MOMENTS = QuerySpec("w_moments", (Atom("orders", "orders", {"prio": "o_orderpriority"}),), ("prio",), (), (Measure("one", "orders", "CAST(o_totalprice AS DECIMAL(18,2))"), Measure("two", "orders", "CAST(o_totalprice AS DECIMAL(18,2)) * CAST(o_totalprice AS DECIMAL(18,2))")))


def _algebra(kind: str, spark: SparkSession, sf_dir: str) -> DataFrame:
    """Signed relations on customers by nation and segment, of which some have negative weights."""
    c = table(spark, sf_dir, "customer").select(F.col("c_nationkey").alias("x"), F.col("c_mktsegment").alias("y"))
    s = table(spark, sf_dir, "supplier").select(F.col("s_nationkey").alias("x"), F.pmod(F.col("s_suppkey"), F.lit(3)).alias("z"))
    r, t = algebra.canonical(c, ["x", "y"]), algebra.canonical(s, ["x", "z"])
    early = algebra.canonical(c.where("x < 12"), ["x", "y"])
    rows = {
        "plus": lambda: algebra.plus(r, early), "minus": lambda: algebra.minus(early, r), "project": lambda: algebra.project(algebra.minus(r, early), ["y"]),
        "join": lambda: algebra.join(r, t), "select": lambda: algebra.select(r, "y = 'BUILDING'"), "restrict": lambda: algebra.restrict(r, t.where("z = 1")), "canonical": lambda: r,
    }[kind]()
    return rows.withColumnRenamed(W, "weight")


_C = "SELECT c_nationkey AS x, c_mktsegment AS y, CAST(1 AS BIGINT) AS w FROM customer"
_ALGEBRA_SQL = {
    "plus": f"SELECT x, y, CAST(sum(w) AS BIGINT) AS weight FROM (SELECT * FROM ({_C}) a UNION ALL SELECT * FROM ({_C}) b WHERE x < 12) u GROUP BY x, y",
    "minus": f"SELECT x, y, CAST(-sum(w) AS BIGINT) AS weight FROM ({_C}) a WHERE x >= 12 GROUP BY x, y",
    "project": f"SELECT y, CAST(sum(w) AS BIGINT) AS weight FROM ({_C}) a WHERE x >= 12 GROUP BY y",
    "join": "SELECT c_nationkey AS x, c_mktsegment AS y, s_suppkey % 3 AS z, count(*) AS weight FROM customer JOIN supplier ON c_nationkey = s_nationkey GROUP BY 1, 2, 3",
    "select": f"SELECT x, y, CAST(sum(w) AS BIGINT) AS weight FROM ({_C}) a WHERE y = 'BUILDING' GROUP BY x, y",
    "restrict": f"SELECT x, y, CAST(sum(w) AS BIGINT) AS weight FROM ({_C}) a WHERE x IN (SELECT s_nationkey FROM supplier WHERE s_suppkey % 3 = 1) GROUP BY x, y",
    "canonical": f"SELECT x, y, CAST(sum(w) AS BIGINT) AS weight FROM ({_C}) a GROUP BY x, y",
}

_SWEEPS = {"lt": "<", "le": "<=", "gt": ">", "ge": ">="}


def _sweep(op: str, keyed: bool, buckets: int | None, spark: SparkSession, sf_dir: str) -> DataFrame:
    """Each order line with the number of lines of the other slice that stand in `op` to it by quantity, which
    ties often."""
    line = table(spark, sf_dir, "lineitem")
    g = algebra.canonical(line.where("l_linenumber = 1").selectExpr("l_suppkey % 14 AS k", "CAST(l_quantity AS DECIMAL(18,2)) AS x", "l_orderkey AS id"), ["k", "x", "id"])
    m = algebra.canonical(line.where("l_linenumber = 2").selectExpr("l_suppkey % 14 AS k", "CAST(l_quantity AS DECIMAL(18,2)) AS z"), ["k", "z"])
    if not keyed:
        m = algebra.project(m, ["z"])
    from livejoin.plans.model import Ineq

    found = ineq.counted_semijoin(g, m, [Ineq("x", op, "z")], buckets)
    return found.select("id", "k", F.col("x").cast("double").alias("x"), F.col(W).alias("cnt"))


def _sweep_sql(op: str, keyed: bool) -> str:
    left = "(SELECT l_suppkey % 14 AS k, CAST(l_quantity AS DOUBLE) AS x, l_orderkey AS id FROM lineitem WHERE l_linenumber = 1) g"
    right = "(SELECT l_suppkey % 14 AS k, CAST(l_quantity AS DOUBLE) AS z FROM lineitem WHERE l_linenumber = 2) m"
    return f"SELECT id, g.k AS k, x, count(*) AS cnt FROM {left}, {right} WHERE x {op} z" + (" AND g.k = m.k" if keyed else "") + " GROUP BY id, g.k, x"


def _theta(spark: SparkSession, sf_dir: str) -> DataFrame:
    """An opaque condition on an edge: prices of a supplier's two slices that differ by at most 100."""
    return present(LiveRep.create(spark, THETA, tables_of(spark, sf_dir, THETA)).result(), THETA.out)


def _theta_spec() -> QuerySpec:
    from livejoin.plans.model import Theta

    near = Theta(("a", "d"), lambda a, d: F.abs(a - d) <= 100)
    atoms = tuple(Atom("lineitem", n, {"sk": "l_suppkey", v: "CAST(l_extendedprice AS DECIMAL(18,2))", o: "l_orderkey"}, f"l_linenumber = {k}") for n, v, o, k in (("r", "a", "oa", 1), ("s", "d", "od", 2)))
    return QuerySpec("w_theta", atoms, ("sk", "a", "oa", "d", "od"), (near,))


THETA = _theta_spec()


def _measure(kind: str, name: str, spark: SparkSession, sf_dir: str, among: dict[str, QuerySpec] = ALL) -> DataFrame:
    spec = among[name]
    if kind == "update_work":
        base, update = split_tables(spark, sf_dir, spec)
        return metrics.update_work(LiveRep.create(spark, spec, base).update(update))
    rep = LiveRep.create(spark, spec, tables_of(spark, sf_dir, spec))
    if kind == "linear_size":
        return metrics.linear_size(rep).select("node", (F.col("tuples") <= F.col("cover")).alias("linear"))
    if kind == "dead_rows":
        return metrics.delay_witness(rep).agg(F.coalesce(F.sum("rows"), F.lit(0)).cast("long").alias("rows"))
    if kind == "output_size":
        return metrics.output_size(rep.result())
    if kind == "database_size":
        return metrics.database_size(rep)
    return metrics.footprint(rep)


def _dead_probes(spark: SparkSession, sf_dir: str) -> DataFrame:
    spec = ALL["w_h3"]
    return baselines.dead_probes(spec, tables_of(spark, sf_dir, spec))


def _pushed(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The fraud query fed event by event in batches through push mode: the sum of all changes."""
    spec, events = ALL["w_fraud_step"], table(spark, sf_dir, "events")
    rep = LiveRep.create(spark, spec, {"events": events.limit(0)})
    total = None
    for k in range(3):
        batch = events.where(F.pmod(F.col("event_id"), F.lit(3)) == k)
        rep.update({"events": batch})
        change = materialise(rep.delta())
        total = change if total is None else algebra.plus(total, change)
    return present(total, spec.out)


def _by_tuple(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Each answer with the event that completed it."""
    from livejoin.streaming.modes import by_tuple, sequenced

    spec = ALL["w_fraud_step"]
    wide = sequenced(spec, {"events": "event_id"})
    events = table(spark, sf_dir, "events")
    rep = LiveRep.create(spark, wide, {"events": events.where("event_id % 2 = 0")})
    rep.update({"events": events.where("event_id % 2 = 1")})
    return by_tuple(rep.delta(), spec).select(*spec.out, "seq", F.col(W).alias("cnt"))


FULL = [n for n in ALL if n not in TOPS]
UPDATES = ["w_fq1", "w_fq2", "w_fq3", "w_fq4", "w_fqx", "w_h1", "w_h3", "w_h6", "w_h12", "w_d7", "w_d19", "w_mm", "w_d3", "w_i1", "w_i2", "w_i4", "w_i6", "w_i8", "w_i9", "w_i10", "w_fraud_step", "w_fraud_anchor", "w_cyc"]
DELTAS = ["w_fq1", "w_fq3", "w_fq4", "w_h3", "w_mm", "w_i1", "w_i3", "w_i4", "w_i9", "w_fraud_step", "w_fraud_anchor"]
COUNTS = ["w_fq1", "w_fqx", "w_i1", "w_i3", "w_i4", "w_i9", "w_fraud_step"]
WHOLE_COUNTS = ["w_i1", "w_i3", "w_i4", "w_i9"]
WHOLE_GROUPS = ["w_i1_by_supplier", "w_i4_by_key"]
BASELINES = {
    "b_recompute_fq4": ("recompute", "w_fq4"), "b_delta1_fq3": ("delta1", "w_fq3"), "b_deltah_fq3": ("deltah_all", "w_fq3"), "b_deltah_left_fq1": ("deltah_left-deep", "w_fq1"), "b_deltah_i4": ("deltah_all", "w_i4"), "b_delta1_i3": ("delta1", "w_i3"),
    "b_array_fq4": ("array", "w_fq4"), "b_pipe_hash_fq1": ("shuffle_hash", "w_fq1"), "b_pipe_merge_fq1": ("merge", "w_fq1"), "b_two_pass_fq1": ("two_pass", "w_fq1"), "b_two_pass_fq5": ("two_pass", "w_fq5"), "b_event_i1": ("event", "w_i1"), "b_event_i4": ("event", "w_i4"),
    "b_sql_fq1": ("sql", "w_fq1"), "b_sql_fq4": ("sql", "w_fq4"), "b_sql_h13": ("sql", "w_h13"), "b_sql_i10": ("sql", "w_i10"), "b_sql_fraud_step": ("sql", "w_fraud_step"),
}


def queries() -> dict[str, Query]:
    out: dict[str, Query] = {}
    for name in FULL:
        out[name] = partial(_span if name == "w_fraud_span" else partial(_enumerated, ALL[name]))
    for name in TOPS:
        out[name] = partial(_topped, name)
    out["w_h18_nested"] = _nested
    out |= {f"{n}_update": partial(_updated, ALL[n]) for n in UPDATES}
    out |= {f"{n}_delta": partial(_changed, ALL[n]) for n in DELTAS}
    out |= {f"{n}_count": partial(_counted, ALL[n]) for n in COUNTS}
    out |= {f"{n}_from_empty": partial(_built_by_update, ALL[n]) for n in ("w_fq1", "w_i4")}
    out |= {f"{n}_stored": partial(_stored, ALL[n]) for n in ("w_fq3", "w_i1", "w_h3")}
    out |= {f"{n}_contains": partial(_contains, n) for n in ("w_fq4", "w_fq3")}
    out["w_fq4_first_rows"] = partial(_limited, ALL["w_fq4"])
    out["w_fq4_first_answers"] = partial(_first_answers, ALL["w_fq4"])
    out |= {k: partial(_baseline, kind, name) for k, (kind, name) in BASELINES.items()}
    out |= {"b_automaton_fraud": _automaton, "w_extremes": _extremes, "w_moments": _moments, "w_theta": _theta, "class_report": _class_query}
    out |= {f"alg_{k}": partial(_algebra, k) for k in _ALGEBRA_SQL}
    for k, op in _SWEEPS.items():
        out[f"sweep_{k}"] = partial(_sweep, op, True, None)
        out[f"sweep_{k}_global"] = partial(_sweep, op, False, None)
    out["sweep_lt_ranges"] = partial(_sweep, "<", True, 8)
    out |= {f"m_linear_size_{n}": partial(_measure, "linear_size", f"w_{n}") for n in ("fq1", "fqx", "i4")}
    out |= {f"m_dead_rows_{n}": partial(_measure, "dead_rows", f"w_{n}") for n in ("fq4", "i3", "fraud_step")}
    out |= {f"m_output_size_{n}": partial(_measure, "output_size", f"w_{n}") for n in ("fq3", "i6")}
    out |= {"m_database_size_fq3": partial(_measure, "database_size", "w_fq3"), "m_footprint_fqx": partial(_measure, "footprint", "w_fqx"), "m_update_work_fq3": partial(_measure, "update_work", "w_fq3"), "m_dead_probes_h3": _dead_probes}
    out |= {"push_fraud_sum": _pushed, "push_tuple_seq": _by_tuple}
    for n in WHOLE_COUNTS:
        out[f"{n}_whole_count"], out[f"{n}_whole_update_count"] = partial(_counted, WHOLE[n]), partial(_counted_after, WHOLE[n])
    out |= {n: partial(_enumerated, WHOLE[n]) for n in WHOLE_GROUPS}
    out |= {f"{n}_contains_whole": partial(_contains, n, part="true") for n in ("w_fq4", "w_fq3")}
    out["m_linear_size_i4_whole"] = partial(_measure, "linear_size", "w_i4", among=WHOLE)
    return out


def _whole_count_sql(name: str, source: Callable[[str], str] = lambda t: t) -> str:
    rows = {"w_i3": specs.chain_sql(source), "w_i4": specs.chain_sql(source, 14)}.get(name) or specs.sql_of(WHOLE[name], source, ())
    return f"SELECT CAST(coalesce(sum(cnt), 0) AS BIGINT) AS total FROM ({rows}) q"


def _node_specs(spec: QuerySpec) -> list[tuple[int, str, QuerySpec, QuerySpec]]:
    """(id, label, the node's relation as a query of the atoms below it, the smallest atom with its label)."""
    out = []
    for n in hypergraph.build_plan(spec).root.walk():
        below, names = list(n.walk()), tuple(sorted(n.label))
        atoms = tuple(spec.atom(m.atom) for m in below if m.atom)
        preds = tuple(p for m in below for edge in m.edges for p in edge)
        cover = next(m.atom for m in below if m.atom and n.label <= m.label)
        out.append((n.id, n.atom or "{" + ",".join(names) + "}", QuerySpec(n.atom or "node", atoms, names, preds), QuerySpec("cover", (spec.atom(cover),), names)))
    return out


def _footprint_sql(spec: QuerySpec) -> str:
    return " UNION ALL ".join(f"SELECT {k} AS node, '{label}' AS label, count(*) AS tuples, CAST(sum(cnt) AS BIGINT) AS weight FROM ({specs.sql_of(own)}) q{k}" for k, label, own, _ in _node_specs(spec))


def _linear_sql(spec: QuerySpec) -> str:
    return " UNION ALL ".join(f"SELECT {k} AS node, (SELECT count(*) FROM ({specs.sql_of(own)}) a) <= (SELECT count(*) FROM ({specs.sql_of(cover)}) b) AS \"linear\"" for k, _, own, cover in _node_specs(spec))


def _work_sql(spec: QuerySpec) -> str:
    parts = []
    for k, label, own, _ in _node_specs(spec):
        if own.out:
            changed = f"(SELECT count(*) FROM ({specs.delta_sql(own, base_sql, final_sql)}) d)"
        else:
            changed = f"(SELECT count(*) FROM ({specs.sql_of(own, base_sql)}) a, ({specs.sql_of(own, final_sql)}) b WHERE a.cnt <> b.cnt)"
        parts.append(f"SELECT {k} AS node, '{label}' AS label, {changed} AS changed")
    return " UNION ALL ".join(parts)


def _dead_probes_sql(spec: QuerySpec) -> str:
    """Tuples of each beginning of the plain pipeline that no full tuple continues; atoms in the given order."""
    parts = []
    for k in range(1, len(spec.atoms)):
        names = tuple(dict.fromkeys(v for a in spec.atoms[:k] for v in a.vars))
        columns = ", ".join(names)
        early, full = specs.sql_of(QuerySpec("early", spec.atoms[:k], names)), specs.sql_of(QuerySpec("full", spec.atoms, names))
        parts.append(f"SELECT {k} AS step, count(*) AS rows FROM (SELECT {columns} FROM ({early}) a EXCEPT SELECT {columns} FROM ({full}) b) q{k}")
    return " UNION ALL ".join(parts)


def oracle_sql() -> dict[str, str]:
    plain = {n: specs.sql_of(s) for n, s in ALL.items()}
    out = {n: plain[n] for n in FULL}
    out |= {n: TOPS[n][1].format(q=plain[n]) for n in TOPS}
    out["w_h18_nested"] = out["w_h18"]
    out |= {f"{n}_update": specs.sql_of(ALL[n], final_sql) for n in UPDATES}
    out |= {f"{n}_delta": specs.delta_sql(ALL[n], base_sql, final_sql) for n in DELTAS}
    out |= {f"{n}_count": f"SELECT CAST(sum(cnt) AS BIGINT) AS total FROM ({plain[n]}) q" for n in COUNTS}
    out |= {f"{n}_from_empty": plain[n] for n in ("w_fq1", "w_i4")}
    out |= {f"{n}_stored": specs.sql_of(ALL[n], final_sql) for n in ("w_fq3", "w_i1", "w_h3")}
    for n in ("w_fq4", "w_fq3"):
        names = ", ".join(ALL[n].out)
        moved = ", ".join("ck + 1 AS ck" if v == "ck" else v for v in ALL[n].out)
        probe = f"SELECT DISTINCT {names} FROM (SELECT {names} FROM a WHERE ck % 7 = 0 UNION ALL SELECT {moved} FROM a WHERE ck % 7 = 0) u"
        out[f"{n}_contains"] = f"WITH a AS ({plain[n]}), p AS ({probe}) SELECT {', '.join('p.' + v for v in ALL[n].out)}, a.cnt IS NOT NULL AS found, coalesce(a.cnt, 0) AS weight FROM p LEFT JOIN a USING ({names})"
    out["w_fq4_first_rows"] = "SELECT CAST(range AS INTEGER) AS n FROM range(10)"
    for k, (kind, name) in BASELINES.items():
        out[k] = specs.delta_sql(ALL[name], base_sql, final_sql) if kind == "event" else specs.sql_of(ALL[name], final_sql if "delta" in kind else lambda t: t)
    out["b_automaton_fraud"] = plain["w_fraud_step"]
    out |= {"w_extremes": specs.sql_of(EXTREMES), "class_report": _class_sql()}
    out["w_moments"] = f"SELECT prio, cnt, round(one / cnt, 4) AS mean, round(two / cnt - (one / cnt) * (one / cnt), 4) AS variance FROM ({specs.sql_of(MOMENTS, final_sql)}) q"
    out["w_theta"] = specs.sql_of(QuerySpec(THETA.name, THETA.atoms, THETA.out)).replace(" GROUP BY", " AND abs(r.a - s.d) <= 100 GROUP BY", 1)
    out |= {f"alg_{k}": v for k, v in _ALGEBRA_SQL.items()}
    for k, op in _SWEEPS.items():
        out[f"sweep_{k}"], out[f"sweep_{k}_global"] = _sweep_sql(op, True), _sweep_sql(op, False)
    out["sweep_lt_ranges"] = _sweep_sql("<", True)
    out |= {f"m_dead_rows_{n}": "SELECT CAST(0 AS BIGINT) AS rows" for n in ("fq4", "i3", "fraud_step")}
    out |= {f"m_output_size_{n}": f"SELECT count(*) AS support, CAST(sum(cnt) AS BIGINT) AS weight FROM ({plain['w_' + n]}) q" for n in ("fq3", "i6")}
    out["m_database_size_fq3"] = "SELECT (SELECT count(*) FROM customer) + (SELECT count(*) FROM supplier) + (SELECT count(*) FROM nation) AS database"
    out |= {f"m_linear_size_{n}": _linear_sql(ALL[f"w_{n}"]) for n in ("fq1", "fqx", "i4")}
    out |= {"m_footprint_fqx": _footprint_sql(ALL["w_fqx"]), "m_update_work_fq3": _work_sql(ALL["w_fq3"]), "m_dead_probes_h3": _dead_probes_sql(ALL["w_h3"])}
    out["push_fraud_sum"] = plain["w_fraud_step"]
    step = ALL["w_fraud_step"]
    out["push_tuple_seq"] = f"SELECT {', '.join(step.out)}, greatest(id1, id2, id3) AS seq, cnt FROM ({plain['w_fraud_step']}) q WHERE id1 % 2 = 1 OR id2 % 2 = 1 OR id3 % 2 = 1"
    for n in WHOLE_COUNTS:
        out[f"{n}_whole_count"], out[f"{n}_whole_update_count"] = _whole_count_sql(n), _whole_count_sql(n, final_sql)
    for n in ("w_fq4", "w_fq3"):
        names = ", ".join(ALL[n].out)
        moved = ", ".join("ck + 1 AS ck" if v == "ck" else v for v in ALL[n].out)
        probe = f"SELECT {names} FROM a UNION SELECT {moved} FROM a"
        out[f"{n}_contains_whole"] = f"WITH a AS ({plain[n]}), p AS ({probe}) SELECT {', '.join('p.' + v for v in ALL[n].out)}, a.cnt IS NOT NULL AS found, coalesce(a.cnt, 0) AS weight FROM p LEFT JOIN a USING ({names})"
    out |= {"w_i1_by_supplier": specs.sql_of(WHOLE["w_i1_by_supplier"]), "w_i4_by_key": specs.chain_sql(domain=14)}
    return out


__all__ = ["PREFIX", "Projected", "Recomputed", "listing", "oracle_sql", "queries"]
