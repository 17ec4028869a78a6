"""The experiment workloads as query specifications, and their plain SQL."""

from __future__ import annotations

import re
from collections.abc import Callable

from livejoin.functions.columns import money
from livejoin.plans.model import Atom, Ineq, Measure, QuerySpec

_RATE = "CAST({} AS DECIMAL(4,2))"
_ONE = "CAST(1 AS DECIMAL(4,2))"
PRICE, QTY = money("l_extendedprice"), money("l_quantity")
DISC, TAX = _RATE.format("l_discount"), _RATE.format("l_tax")
REVENUE = f"{PRICE} * ({_ONE} - {DISC})"
CHARGE = f"{REVENUE} * ({_ONE} + {TAX})"

CUSTOMER = {"ck": "c_custkey", "nk": "c_nationkey"}
ORDERS = {"ok": "o_orderkey", "ck": "o_custkey"}
LINE = {"ok": "l_orderkey", "pk": "l_partkey", "sk": "l_suppkey", "ln": "l_linenumber"}


def _atom(table: str, vars: dict[str, str], where: str | None = None, alias: str | None = None) -> Atom:
    return Atom(table, alias or table, vars, where)


def _pick(vars: dict[str, str], *names: str, **more: str) -> dict[str, str]:
    return {**{n: vars[n] for n in names}, **more}


def _all(name: str, *atoms: Atom, preds: tuple = ()) -> QuerySpec:
    return QuerySpec(name, atoms, tuple(dict.fromkeys(v for a in atoms for v in a.vars)), preds)


def _year(column: str, year: int) -> str:
    return f"{column} >= TIMESTAMP_NTZ '{year}-01-01' AND {column} < TIMESTAMP_NTZ '{year + 1}-01-01'"


def equi() -> dict[str, QuerySpec]:
    """Full joins, aggregate queries, and the shapes that the method rejects or widens."""
    nation, region = {"nk": "n_nationkey", "rk": "n_regionkey"}, {"rk": "r_regionkey", "rname": "r_name"}
    supplier = {"sk": "s_suppkey", "nk": "s_nationkey"}
    sums = lambda **m: tuple(Measure(k, "lineitem", v) for k, v in m.items())
    specs = [
        _all("w_fq1", _atom("customer", CUSTOMER), _atom("orders", _pick(ORDERS, "ok", "ck", od="o_orderdate")), _atom("lineitem", _pick(LINE, *LINE, price=PRICE))),
        _all("w_fq2", _atom("lineitem", LINE), _atom("orders", ORDERS), _atom("part", {"pk": "p_partkey", "brand": "p_brand"}), _atom("supplier", supplier)),
        _all("w_fq3", _atom("customer", CUSTOMER), _atom("supplier", supplier), _atom("nation", {"nk": "n_nationkey", "nname": "n_name"})),
        _all("w_fq4", _atom("region", region), _atom("nation", nation), _atom("customer", CUSTOMER), _atom("orders", ORDERS)),
        _all("w_fq5", _atom("lineitem", LINE), _atom("orders", ORDERS), _atom("customer", CUSTOMER), _atom("nation", {"nk": "n_nationkey", "nname": "n_name"}), _atom("part", {"pk": "p_partkey", "size": "p_size"}), _atom("supplier", {"sk": "s_suppkey", "sname": "s_name"})),
        _all("w_fqx", _atom("lineitem", {"pk": "l_partkey", "oka": "l_orderkey", "lna": "l_linenumber"}, alias="a"), _atom("lineitem", {"pk": "l_partkey", "okb": "l_orderkey", "lnb": "l_linenumber"}, alias="b")),
        QuerySpec("w_h1", (_atom("lineitem", {"flag": "l_returnflag", "status": "l_linestatus"}, "l_shipdate <= TIMESTAMP_NTZ '2001-06-01'"),), ("flag", "status"), (), sums(qty=QTY, price=PRICE, disc_price=REVENUE, charge=CHARGE, disc=DISC)),
        QuerySpec("w_h3", (_atom("customer", _pick(CUSTOMER, "ck"), "c_mktsegment = 'BUILDING'"), _atom("orders", _pick(ORDERS, "ok", "ck", od="o_orderdate", prio="o_orderpriority"), "o_orderdate < TIMESTAMP_NTZ '1998-03-15'"), _atom("lineitem", _pick(LINE, "ok"), "l_shipdate > TIMESTAMP_NTZ '1998-03-15'")), ("ok", "od", "prio"), (), sums(revenue=REVENUE)),
        QuerySpec("w_h4", (_atom("orders", {"ok": "o_orderkey", "prio": "o_orderpriority"}, "o_orderdate >= TIMESTAMP_NTZ '1997-07-01' AND o_orderdate < TIMESTAMP_NTZ '1997-10-01'"), _atom("lineitem", _pick(LINE, "ok"), "l_returnflag = 'R'")), ("ok", "prio")),
        QuerySpec("w_h6", (_atom("lineitem", _pick(LINE, "ok"), _year("l_shipdate", 1997) + " AND l_discount BETWEEN 0.045 AND 0.075 AND l_quantity < 24"),), (), (), sums(revenue=f"{PRICE} * {DISC}")),
        QuerySpec("w_h9", (_atom("part", {"pk": "p_partkey", "retail": money("p_retailprice")}, "p_name LIKE '%red%'"), _atom("lineitem", _pick(LINE, "ok", "pk", "sk")), _atom("supplier", supplier), _atom("orders", {"ok": "o_orderkey", "yr": "year(o_orderdate)"}), _atom("nation", {"nk": "n_nationkey", "nname": "n_name"})), ("nname", "yr", "retail"), (), sums(revenue=REVENUE, qty=QTY)),
        QuerySpec("w_h12", (_atom("orders", {"ok": "o_orderkey"}), _atom("lineitem", {"ok": "l_orderkey", "status": "l_linestatus"}, _year("l_shipdate", 1997))), ("status",), (), (Measure("high", "orders", "CASE WHEN o_orderpriority IN ('1-URGENT', '2-HIGH') THEN 1 ELSE 0 END"), Measure("low", "orders", "CASE WHEN o_orderpriority IN ('1-URGENT', '2-HIGH') THEN 0 ELSE 1 END"))),
        QuerySpec("w_h13", (_atom("customer", _pick(CUSTOMER, "ck")), _atom("orders", ORDERS, "o_orderpriority <> '5-LOW'")), ("ck",)),
        QuerySpec("w_h16", (_atom("part", {"pk": "p_partkey", "brand": "p_brand", "type": "p_type", "size": "p_size"}, "p_size IN (1, 4, 7, 12, 19, 23, 36, 45)"), _atom("lineitem", _pick(LINE, "pk", "sk"))), ("brand", "type", "size", "sk")),
        QuerySpec("w_h18", (_atom("customer", {"ck": "c_custkey", "cname": "c_name"}), _atom("orders", _pick(ORDERS, "ok", "ck", od="o_orderdate")), _atom("lineitem", _pick(LINE, "ok"))), ("cname", "ck", "ok", "od"), (), sums(qty=QTY)),
        QuerySpec("w_d3", (_atom("lineitem", _pick(LINE, "ok", "pk")), _atom("orders", {"ok": "o_orderkey", "yr": "year(o_orderdate)"}, "month(o_orderdate) = 11"), _atom("part", {"pk": "p_partkey", "brand": "p_brand"}, "p_brand IN ('Brand#1', 'Brand#2', 'Brand#3')")), ("yr", "brand"), (), sums(price=PRICE)),
        QuerySpec("w_d7", (_atom("lineitem", _pick(LINE, "ok", "pk")), _atom("orders", ORDERS), _atom("customer", _pick(CUSTOMER, "ck"), "c_mktsegment = 'MACHINERY'"), _atom("part", {"pk": "p_partkey"})), ("pk",), (), sums(qty=QTY, price=PRICE, disc=DISC, tax=TAX)),
        QuerySpec("w_d19", (_atom("lineitem", _pick(LINE, "ok", "pk")), _atom("orders", ORDERS, "o_orderdate >= TIMESTAMP_NTZ '1998-11-01' AND o_orderdate < TIMESTAMP_NTZ '1998-12-01'"), _atom("customer", CUSTOMER), _atom("nation", {"nk": "n_nationkey"}), _atom("part", {"pk": "p_partkey", "brand": "p_brand", "type": "p_type"})), ("brand", "type"), (), sums(price=PRICE)),
        QuerySpec("w_d22", (_atom("lineitem", _pick(LINE, "pk", "sk")), _atom("part", {"pk": "p_partkey", "brand": "p_brand", "type": "p_type", "size": "p_size"}), _atom("supplier", {"sk": "s_suppkey"})), ("brand", "type", "size"), (), sums(qty=QTY)),
        _all("w_cyc", _atom("customer", CUSTOMER), _atom("orders", ORDERS), _atom("lineitem", _pick(LINE, "ok", "sk")), _atom("supplier", supplier)),
        _all("w_tri", *[_atom("lineitem", v, f"l_linenumber = {k}", n) for k, (n, v) in enumerate((("r", {"x": "l_partkey", "y": "l_suppkey"}), ("s", {"y": "l_suppkey", "z": "l_orderkey"}), ("t", {"x": "l_partkey", "z": "l_orderkey"})), 1)]),
        QuerySpec("w_mm", (_atom("orders", ORDERS), _atom("lineitem", _pick(LINE, "ok", "sk"))), ("ck", "sk")),
    ]
    return {s.name: s for s in specs}


def inequality(limit: int | None = 200, domain: int = 14) -> dict[str, QuerySpec]:
    """The inequality benchmark over three slices of lineitem, of order keys below `limit`."""

    def cut(alias: str, number: int, **vars: str) -> Atom:
        return _atom("lineitem", vars, f"l_linenumber = {number}" + (f" AND l_orderkey < {limit}" if limit is not None else ""), alias)

    key = f"l_suppkey % {domain}"
    r = cut("r", 1, a=PRICE, b="l_partkey", c="l_suppkey")
    s, t = cut("s", 2, d=PRICE, e="l_partkey", f="l_suppkey"), cut("t", 3, g=PRICE, h="l_partkey", i="l_suppkey")
    s2, t2 = cut("s", 2, d=PRICE, e=QTY, f="l_suppkey"), cut("t", 3, g=QTY, h="l_partkey", i="l_suppkey")
    sk, tk = cut("s", 2, d=PRICE, e="l_partkey", f="l_suppkey", k=key), cut("t", 3, g=PRICE, h="l_partkey", i="l_suppkey", k=key)
    rising = (Ineq("a", "<", "d"), Ineq("d", "<", "g"))
    specs = [
        _all("w_i1", r, s, preds=rising[:1]),
        _all("w_i2", r, s2, t2, preds=(Ineq("a", "<", "d"), Ineq("e", "<", "g"))),
        _all("w_i3", r, s, t, preds=rising),
        _all("w_i4", r, sk, tk, preds=rising),
        QuerySpec("w_i5", (r, s, t), tuple("abdefgh"), rising),
        QuerySpec("w_i6", (r, sk, tk), tuple("defghk"), rising),
        QuerySpec("w_i7", (r, s, t), tuple("bcefhi"), rising),
        QuerySpec("w_i8", (r, sk, tk), tuple("bcefhi"), rising),
        _all("w_i9", cut("r", 1, a=PRICE, q1=QTY, b="l_partkey"), cut("s", 2, d=PRICE, q2=QTY, e="l_partkey"), preds=(Ineq("a", "<", "d"), Ineq("q1", ">=", "q2"))),
        _all("w_i10", _atom("supplier", {"sk": "s_suppkey", "sb": money("s_acctbal")}), _atom("customer", {"ck": "c_custkey", "cb": money("c_acctbal")}), preds=(Ineq("sb", "<", "cb"),)),
    ]
    return {x.name: x for x in specs}


def whole() -> dict[str, QuerySpec]:
    """The inequality benchmark over the whole slices, and its answers in groups, which stay small."""
    specs = inequality(None)
    by = lambda name, of, *out: QuerySpec(name, specs[of].atoms, out, specs[of].preds)
    return specs | {x.name: x for x in (by("w_i1_by_supplier", "w_i1", "f"), by("w_i4_by_key", "w_i4", "k"))}


def _purchase(n: int, small: float, large: float) -> Atom:
    return _atom("events", {"u": "user_id", f"id{n}": "event_id", f"ts{n}": "ts"}, f"value > {large}" if n == 3 else f"value < {small}", f"e{n}")


def fraud(window: str = "1 DAY", small: float = 50, large: float = 150) -> dict[str, QuerySpec]:
    """Two small purchases and a large one of one user: in steps, each close to the large one, or within a span."""
    atoms = tuple(_purchase(n, small, large) for n in (1, 2, 3))
    close = lambda a, b: (Ineq(a, "<", b), Ineq(b, "<", a, f"INTERVAL {window}"))
    specs = [
        _all("w_fraud_step", *atoms, preds=(*close("ts1", "ts2"), *close("ts2", "ts3"))),
        _all("w_fraud_anchor", *atoms, preds=(*close("ts1", "ts3"), *close("ts2", "ts3"))),
        _all("w_fraud_span", *atoms, preds=(Ineq("ts1", "<", "ts2"), Ineq("ts2", "<", "ts3"), Ineq("ts3", "<", "ts1", f"INTERVAL {window}"))),
    ]
    return {x.name: x for x in specs}


def every() -> dict[str, QuerySpec]:
    return equi() | inequality() | fraud()


def sql_of(spec: QuerySpec, source: Callable[[str], str] = lambda name: name, out: tuple[str, ...] | None = None) -> str:
    """The query as one plain SQL join: output variables, `cnt`, and measures; decimals as doubles."""
    parts = []
    for a in spec.atoms:
        columns = [f"{e} AS {v}" for v, e in a.vars.items()] + [f"{m.expr} AS m_{m.name}" for m in spec.measures if m.atom == a.alias]
        where = f" WHERE {a.where}" if a.where else ""
        parts.append(f"(SELECT {', '.join(columns)} FROM {source(a.table)}{where}) {a.alias}")
    home = {v: next(a.alias for a in spec.atoms if v in a.vars) for v in spec.variables}
    conditions = [f"{home[v]}.{v} = {a.alias}.{v}" for a in spec.atoms for v in a.vars if home[v] != a.alias]
    for p in spec.preds:
        conditions.append(re.sub(r"\b([a-z]\w*)\b", lambda m: f"{home[m[1]]}.{m[1]}" if m[1] in home else m[1], p.sql()))
    exact = {v for a in spec.atoms for v, e in a.vars.items() if "DECIMAL" in e}
    out = spec.out if out is None else out
    shown = [f"CAST({home[v]}.{v} AS DOUBLE) AS {v}" if v in exact else f"{home[v]}.{v} AS {v}" for v in out]
    measures = [f"CAST({m.how}({m.atom}.m_{m.name}) AS {'DOUBLE' if 'DECIMAL' in m.expr else 'BIGINT'}) AS {m.name}" for m in spec.measures]
    grouped = f" GROUP BY {', '.join(f'{home[v]}.{v}' for v in out)}" if out else ""
    text = f"SELECT {', '.join([*shown, 'count(*) AS cnt', *measures])} FROM {', '.join(parts)}" + (f" WHERE {' AND '.join(conditions)}" if conditions else "") + grouped
    return text.replace("TIMESTAMP_NTZ", "TIMESTAMP")


def chain_sql(source: Callable[[str], str] = lambda name: name, domain: int | None = None) -> str:
    """How many r < s < t by price there are over the whole slices, from running sums over the prices; with
    `domain`, for each key that s and t share."""
    key = f"l_suppkey % {domain}" if domain else "0"
    counted = ", ".join(f"sum(CASE WHEN l_linenumber = {n} THEN 1 ELSE 0 END) AS {c}" for n, c in ((1, "nr"), (2, "ns"), (3, "nt")))
    return (
        f"WITH p AS (SELECT {PRICE} AS v, {key} AS k, {counted} FROM {source('lineitem')} x WHERE {PRICE} IS NOT NULL GROUP BY 1, 2), "
        "lower AS (SELECT v, sum(sum(nr)) OVER (ORDER BY v) - sum(nr) AS lo FROM p GROUP BY v), "
        "upper AS (SELECT v, k, ns, sum(nt) OVER (PARTITION BY k) - sum(nt) OVER (PARTITION BY k ORDER BY v) AS hi FROM p WHERE k IS NOT NULL) "
        "SELECT k, CAST(sum(ns * lo * hi) AS BIGINT) AS cnt FROM upper JOIN lower USING (v) GROUP BY k HAVING sum(ns * lo * hi) > 0"
    )


def delta_sql(spec: QuerySpec, old: Callable[[str], str], new: Callable[[str], str]) -> str:
    """New answer minus old answer, weights only."""
    names = ", ".join(spec.out)
    a, b = sql_of(spec, new), sql_of(spec, old)
    return f"SELECT {names}, CAST(sum(cnt) AS BIGINT) AS cnt FROM (SELECT {names}, cnt FROM ({a}) x UNION ALL SELECT {names}, -cnt FROM ({b}) y) z GROUP BY {names} HAVING sum(cnt) <> 0"
