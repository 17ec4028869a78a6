"""Personal data by candidates and gradient boosting, in DataFrame operations only.

Four patterns give the base spans.  Wider generators propose further spans, which may overlap; boosted trees
judge each by its format and by the text before it, and a calibrated threshold decides which become spans.
The trees are fitted on the driver, to the candidates that the same generators find in made-up texts, and applied as
one expression.
"""

from __future__ import annotations

import random
import string
from dataclasses import dataclass

import numpy as np
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

KINDS = ("email", "ip", "card", "phone", "number", "iban", "masked", "secret")
# The patterns of the base spans.  A run of characters that can start an address is entered at
# its start only (or where the match before ended), and repeats that cannot be cut short are possessive: the
# matches are those of the plain patterns, found in linear time and without recursion.
EMAIL = r"(?:\G|(?<![A-Za-z0-9._%+-]))[A-Za-z0-9._%+-]++@[A-Za-z0-9-]++(?:\.[A-Za-z0-9-]++)++"
IP = r"[0-9]++\.[0-9]++\.[0-9]++\.[0-9]++"
CARD = r"[0-9](?:[\x20-]?[0-9])++"
PHONE = r"\+[0-9][\x20().0-9-]+[0-9]"
# The generators of further candidates.
NUMBER = r"\(?[0-9](?:[\x20().-]{0,2}[0-9]){6,17}+"
IBAN = r"\b[A-Z]{2}[0-9]{2}(?:\x20?[A-Z0-9]{4}){2,7}(?:\x20?[A-Z0-9]{1,3})?\b"
MASKED = r"[A-Za-z0-9._%+-]{1,64}+\x20?(?:\[at\]|\(at\)|\{at\})\x20?[A-Za-z0-9-]{1,63}+(?:\x20?(?:\.|\[dot\]|\(dot\))\x20?[A-Za-z0-9-]{1,63}+){1,5}"
_KEY = r"(?:password|passwd|pwd|passphrase|secret|token|api[_-]?key|access[_-]?key|private[_-]?key|auth[_-]?key|credentials?)[\x22']?\x20{0,2}[:=]\x20{0,2}[\x22']?"
KEYED = rf"(?i){_KEY}[^\s\x22'<>,;]{{4,128}}+"
TOKEN = r"(?<![A-Za-z0-9_+/-])[A-Za-z0-9_+/-]{16,512}+={0,2}"
CONTEXT = 24  # code points before a candidate that its features look at
_HINTS = r"(?i)(?:phone|tel|call|mobile|fax|whatsapp|contact)"
_IDS = r"(?i)(?:ssn|social|passport|account|iban|card|tax|insur|patient|license no|id no)"
_SECRET = r"(?i)(?:passw(?:or)?d|pwd|passphrase|secret|token|key|auth|credentials?|bearer)[\x22']?\x20{0,2}[:=]?\x20{0,2}[\x22']?$"
_GIVEN = r"[:=]\x20{0,2}[\x22']?$"
_DIGEST = r"(?i)(?:commit|revision|rev|sha-?[0-9]*|md5|checksum|digest|hash|uuid|etag)[\x20:=#]{0,3}$"
_MADE = r"^(?:AKIA|ASIA|gh[pousr]_|github_pat_|sk_live_|sk_test_|sk-|xox[abprs]-|AIza|glpat-|eyJ)"  # beginnings of well-known kinds of keys
_PLAIN = r"(?i)(?:order|version|isbn|page|price|total|invoice|date|year|build|usd|eur|room|part)"


def find(text: Column, pattern: str, wanted: Column) -> Column:
    """Array of (start, end, value) of the leftmost matches that do not overlap, in code points; empty unless `wanted`."""
    found, gaps = F.regexp_extract_all(text, F.lit(pattern), F.lit(0)), F.split(text, pattern, -1)
    sizes = F.zip_with(found, gaps, lambda m, g: F.struct(m.alias("value"), F.length(m).alias("size"), F.length(g).alias("gap")))
    empty = F.struct(F.lit(0).alias("at"), F.array().cast("array<struct<start:int,end:int,value:string>>").alias("out"))

    def step(state, x):
        start = state["at"] + x["gap"]
        end = start + x["size"]
        return F.struct(end.alias("at"), F.array_append(state["out"], F.struct(start.alias("start"), end.alias("end"), x["value"].alias("value"))).alias("out"))

    pairs = F.filter(sizes, lambda x: x["value"].isNotNull())
    spans = F.aggregate(pairs, empty, step, lambda s: s["out"])
    return F.when(wanted, spans).otherwise(F.array().cast("array<struct<start:int,end:int,value:string>>"))


def digits(value: Column) -> Column:
    return F.regexp_replace(value, "[^0-9]", "")


def luhn(value: Column) -> Column:
    """Whether the digits pass the check of payment cards."""
    chars = F.split(F.reverse(digits(value)), "")

    def weight(c, k):
        d = c.cast("int")
        doubled = F.when(k % 2 == 1, d * 2).otherwise(d)
        return F.when(doubled > 9, doubled - 9).otherwise(doubled)

    total = F.aggregate(F.transform(F.filter(chars, lambda c: c != ""), weight), F.lit(0), lambda a, x: a + x)
    return total % 10 == 0


def _base(text: Column) -> dict[str, Column]:
    digit, ip = text.rlike("[0-9]"), text.rlike(r"[0-9]\.[0-9]")
    long_run = text.rlike(r"[0-9](?:[\x20-]?[0-9]){11}")
    part = lambda m: F.forall(F.split(m["value"], r"\."), lambda p: F.length(F.regexp_replace(p, "^0+", "")) < 4)
    low = lambda m: F.forall(F.split(m["value"], r"\."), lambda p: F.right(F.concat(F.lit("000"), p), F.lit(3)).cast("int") <= 255)
    size = lambda m: F.length(digits(m["value"]))
    return {
        "email": find(text, EMAIL, F.contains(text, F.lit("@"))),
        "ip": F.filter(find(text, IP, digit & ip), lambda m: part(m) & low(m)),
        "card": F.filter(find(text, CARD, long_run), lambda m: size(m).between(12, 19) & luhn(m["value"])),
        "phone": F.filter(find(text, PHONE, F.contains(text, F.lit("+")) & digit), lambda m: size(m).between(9, 15)),
    }


def features(value: Column, before: Column) -> list[Column]:
    """What the trees look at: the format of a candidate and the text before it."""
    n = F.length(digits(value))
    groups = F.length(F.regexp_replace(value, r"[^\x20().-]", ""))
    hit = lambda pattern: before.rlike(pattern).cast("double")
    form = lambda pattern: value.rlike(pattern).cast("double")
    letters = F.length(F.regexp_replace(value, "[^A-Za-z]", ""))
    different = F.size(F.array_distinct(F.split(value, "")))
    switches = F.size(F.regexp_extract_all(value, F.lit("[A-Za-z][0-9]|[0-9][A-Za-z]"), F.lit(0)))
    return [
        n.cast("double"), groups.cast("double"), F.length(value).cast("double"), form(r"^\([0-9]{3}\)|^[0-9]{3}[\x20.-][0-9]{3}[\x20.-][0-9]{4}$"),
        form(r"^[0-9]{3}-[0-9]{2}-[0-9]{4}$"), form(r"^[A-Z]{2}[0-9]{2}"), form("(?i)at[])}]"), form(r"^(?:19|20)[0-9]{2}[\x20.-]|[\x20.-](?:19|20)[0-9]{2}$"),
        luhn(value).cast("double"), hit(_HINTS), hit(_IDS), hit(_PLAIN),
        letters.cast("double"), different.cast("double"), switches.cast("double"), form("^[0-9a-fA-F]+$"), form(_MADE), form("[a-z]{7}|[A-Z]{7}"), form("[_/-]"), form("[A-Z]") * form("[a-z]"),
        hit(_SECRET), hit(_GIVEN), hit(_DIGEST), before.rlike("[A-Za-z0-9_]$").cast("double"),
    ]


@dataclass(frozen=True)
class Boosted:
    """Trees of depth two over thresholds: (feature, cut, feature, cut, leaf values), a start and a threshold."""

    start: float
    trees: tuple
    threshold: float

    def margin(self, x: Column) -> Column:
        total = F.lit(self.start)
        for f, cut, g, other, leaves in self.trees:
            a, b = x[f] > F.lit(cut), x[g] > F.lit(other)
            total = total + F.when(a, F.when(b, leaves[3]).otherwise(leaves[2])).otherwise(F.when(b, leaves[1]).otherwise(leaves[0]))
        return total

    def raw(self, x: np.ndarray) -> np.ndarray:
        total = np.full(len(x), self.start)
        for f, cut, g, other, leaves in self.trees:
            total += np.array(leaves)[2 * (x[:, f] > cut) + (x[:, g] > other)]
        return total


def boost(x: np.ndarray, y: np.ndarray, rounds: int = 40, rate: float = 0.4, ridge: float = 1.0, precision: float = 0.98) -> Boosted:
    """Gradient boosting of the logistic loss; the threshold is the lowest margin that keeps `precision` on the fifth held out."""
    held = np.arange(len(y)) % 5 == 0
    u, v = x[~held], y[~held]
    cuts = [(f, float(c)) for f in range(x.shape[1]) for c in np.unique(np.quantile(u[:, f], np.linspace(0.05, 0.95, 10)))]
    bits = np.array([u[:, f] > c for f, c in cuts], float)
    share = min(max(float(v.mean()), 1e-3), 1 - 1e-3)
    model = Boosted(float(np.log(share / (1 - share))), (), 0.0)
    margin = np.full(len(v), model.start)
    for _ in range(rounds):
        p = 1 / (1 + np.exp(-margin))
        g, h = v - p, p * (1 - p)

        def gain(part: np.ndarray) -> np.ndarray:
            right_g, right_h = bits @ (g * part), bits @ (h * part)
            left_g, left_h = (g * part).sum() - right_g, (h * part).sum() - right_h
            return right_g**2 / (right_h + ridge) + left_g**2 / (left_h + ridge)

        first = int(gain(np.ones(len(v))).argmax())
        side = bits[first]
        second = int((gain(side) + gain(1 - side)).argmax())
        leaf = (2 * side + bits[second]).astype(int)
        leaves = tuple(round(float(rate * g[leaf == k].sum() / (h[leaf == k].sum() + ridge)), 6) for k in range(4))
        model = Boosted(model.start, (*model.trees, (*cuts[first], *cuts[second], leaves)), 0.0)
        margin += np.array(leaves)[leaf]
    score, truth = model.raw(x[held]), y[held]
    order = np.argsort(-score)
    right = np.cumsum(truth[order]) / np.arange(1, len(order) + 1)
    good = np.flatnonzero(right >= precision)
    threshold = float(score[order[good[-1]]]) if len(good) else float("inf")
    return Boosted(model.start, model.trees, threshold)


def examples(count: int = 4000, seed: int = 11) -> list[tuple[str, int, int, bool]]:
    """(text, start, end, whether it is personal or secret) of one item in each: generated data and look-alikes, with
    hints that do not always tell."""
    r = random.Random(seed)
    of = lambda signs, n: "".join(r.choice(signs) for _ in range(n))
    d, hexes, mixed = (lambda n: of(string.digits, n)), "0123456789abcdef", string.ascii_letters + string.digits
    word = lambda: of("abcdefghiklmnoprstuvw", r.randint(2, 9))
    hints = {
        "phone": ["phone ", "tel: ", "call me at ", "mobile "], "id": ["ssn ", "passport ", "account ", "patient "], "plain": ["order ", "version ", "isbn ", "page ", "invoice ", "date ", "part "],
        "secret": ["token = \"", "token: ", "api_key=", "secret = '", "Authorization key: ", "API-KEY = ", "password: ", "TOKEN = \""], "made": ["", "", "use ", "key ", "here: "], "digest": ["commit ", "sha1 ", "md5: ", "checksum=", "revision "],
    }
    hexed = lambda: (lambda s: s.upper() if r.random() < 0.2 else s)(of(hexes, r.choice([24, 32, 40, 40, 64])))
    good = [
        ("phone", lambda: f"({d(3)}) {d(3)}-{d(4)}"), ("phone", lambda: f"{d(3)}-{d(3)}-{d(4)}"), ("phone", lambda: f"{d(3)}.{d(3)}.{d(4)}"), ("phone", lambda: f"0{d(3)} {d(3)} {d(3)}"),
        ("id", lambda: f"{d(3)}-{d(2)}-{d(4)}"), ("id", lambda: r.choice(["DE", "FR", "ES", "GB"]) + d(2) + "".join(f" {d(4)}" for _ in range(4))), ("id", lambda: r.choice(["DE", "NL"]) + d(18)),
        ("phone", lambda: f"john.{d(2)} [at] mail{d(1)}.org"), ("phone", lambda: f"jane(at)site{d(1)} (dot) com"), ("id", lambda: d(9)),
        ("secret", hexed), ("secret", hexed), ("secret", lambda: of(mixed, r.randint(20, 48))), ("secret", lambda: of(mixed + "+/", 43) + "="), ("secret", lambda: of(mixed + "!#%", r.randint(6, 12))),
        ("made", lambda: r.choice(["ghp_", "gho_"]) + of(mixed, 36)), ("made", lambda: "AKIA" + of(string.ascii_uppercase + string.digits, 16)), ("made", lambda: r.choice(["sk_live_", "glpat-", "AIza", "eyJ"]) + of(mixed, r.randint(20, 40))),
    ]
    bad = [
        lambda: f"{r.randint(1950, 2030)}-{r.randint(1, 12):02}-{r.randint(1, 28):02}", lambda: f"{r.randint(1, 28):02}.{r.randint(1, 12):02}.{r.randint(1950, 2030)}", lambda: d(r.randint(7, 18)),
        lambda: f"978-{d(1)}-{d(4)}-{d(4)}-{d(1)}", lambda: f"{d(1)}.{d(2)}.{d(3)}.{d(4)}", lambda: f"{d(4)} {d(4)}", lambda: f"{r.randint(1950, 2030)} {r.randint(1950, 2030)}", lambda: f"{d(2)} {d(3)} {d(3)}",
        lambda: "_".join(word() for _ in range(4)) + r.choice(["", d(2)]), lambda: "-".join(word() for _ in range(4)) + r.choice(["", "-" + d(4)]), lambda: "/".join([word(), word(), "v" + d(1), word() + d(1)]),
        lambda: of("abcdefghiklmnoprstuvw", r.randint(16, 30)), lambda: of("ABCDEFGHIKLMNOPRSTUVW", r.randint(16, 24)) + r.choice(["", d(1)]), lambda: word().title() + word().title() + word().title() + d(2),
        lambda: r.choice("=-_ax1") * r.randint(16, 60), lambda: f"{d(4)}-{d(2)}-{d(2)}T{d(2)}-{d(2)}-{d(2)}", lambda: d(r.randint(19, 30)),
    ]
    out = []
    for k in range(count):
        if k % 2:
            kind, make = r.choice(good)
            keep = {"id": 0.97, "secret": 0.98}.get(kind, 0.6)
            hint = r.choice(hints[kind]) if r.random() < keep else r.choice(["the ", "see ", "was ", "it is "]) if kind != "secret" else "bearer "
            item = make()
        elif k % 10 == 0:
            hint, item = r.choice(hints["digest"]), hexed()
        else:
            hint = r.choice(hints["plain"]) if r.random() < 0.5 else r.choice(["the ", "and so on ", "see ", "was ", "here: ", "", "it is "]) if r.random() < 0.96 else r.choice(hints["phone"])
            item = r.choice(bad)()
        before = " ".join(word() for _ in range(r.randint(0, 6))) + r.choice([" ", ". ", ", "])
        start = len(before) + len(hint)
        end = r.choice(["\"", "'", " "]) + " ".join(word() for _ in range(r.randint(0, 5)))
        out.append((before + hint + item + end, start, start + len(item), bool(k % 2)))
    return out


def _candidates(source: DataFrame) -> DataFrame:
    """(doc_id, base, open): the base spans, and the generators' candidates with their features."""
    place = lambda kind: F.lit(KINDS.index(kind))
    shape = lambda kind: lambda m: F.struct(m["start"].alias("start"), place(kind).alias("kind"), m["end"].alias("end"))
    text = F.col("text")
    staged = source.withColumns({k: v for k, v in _base(text).items()})
    base = F.array_sort(F.concat(*[F.transform(k, shape(k)) for k in KINDS[:4]]))
    given = F.contains(text, F.lit("=")) | F.contains(text, F.lit(":"))
    wide = [
        ("number", NUMBER, text.rlike(r"[0-9](?:[\x20().-]{0,2}[0-9]){6}")),
        ("iban", IBAN, text.rlike(r"\b[A-Z]{2}[0-9]{2}\x20?[A-Z0-9]{4}")),
        ("masked", MASKED, text.rlike(r"[\[({]at[\])}]")),
        ("secret", TOKEN, text.rlike(r"(?<![A-Za-z0-9_+/-])[A-Za-z0-9_+/-]{16}")),
        ("secret", KEYED, given & text.rlike(r"(?i)(?:pass|pwd|secret|token|key|cred)[a-z]{0,8}[\x22']?\x20{0,2}[:=]")),
    ]

    def candidate(kind, pattern, wanted):
        def value_of(m):  # of a key and its value only the value is meant
            value = F.regexp_replace(m["value"], rf"(?i)^{_KEY}", "")
            return F.struct((m["end"] - F.length(value)).alias("start"), m["end"].alias("end"), value.alias("value"))

        def named(m):
            before = F.substring(text, F.greatest(m["start"] - CONTEXT + 1, F.lit(1)), F.least(m["start"], F.lit(CONTEXT)))
            return F.struct(m["start"].alias("start"), place(kind).alias("kind"), m["end"].alias("end"), F.array(*features(m["value"], before)).alias("x"))

        found = find(text, pattern, wanted)
        return F.transform(F.transform(found, value_of) if pattern == KEYED else found, named)

    return staged.select("doc_id", base.alias("base"), F.concat(*[candidate(*w) for w in wide]).alias("open"))


def fit(spark: SparkSession, count: int = 4000) -> Boosted:
    """The model, from the candidates that the generators find in the made-up texts: those that are the planted item,
    but for a few characters, are right if it is personal or secret; all others, such as a part of it, are wrong."""
    made = examples(count)
    rows = _candidates(spark.createDataFrame([(k, e[0]) for k, e in enumerate(made)], "doc_id long, text string").coalesce(4)).select("doc_id", "open").collect()
    x, y = [], []
    for row in sorted(rows, key=lambda row: row.doc_id):
        _, start, end, good = made[row.doc_id]
        for c in row.open:
            shared = max(0, min(end, c.end) - max(start, c.start))
            x.append(c.x)
            y.append(float(good and shared >= 0.8 * max(end - start, c.end - c.start)))
    return boost(np.array(x, float), np.array(y))


def personal_data(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", model: Boosted | None = None) -> DataFrame:
    """One row for each row of `docs`: doc_id, base (the four kinds of base spans) and spans (all).

    Spans are (start, place of the kind in KINDS, end) in code points, end exclusive, in that order.  A base
    match that fails its check is dropped and not tried again.  Candidates of the generators that touch a base
    span without holding all of it and more, or that touch an earlier or longer accepted span, are dropped.  Null and
    empty texts have no spans; repeated rows are judged alike; other columns are ignored.
    """
    model = model or fit(docs.sparkSession)
    source = docs.select(F.col(id_col).alias("doc_id"), F.coalesce(F.col(text_col), F.lit("")).alias("text"))
    holds = lambda c, b: (c["start"] <= b["start"]) & (b["end"] <= c["end"]) & (b["end"] - b["start"] < c["end"] - c["start"])
    clear = lambda c: ~F.exists("base", lambda b: (b["start"] < c["end"]) & (c["start"] < b["end"]) & ~holds(c, b))
    staged = _candidates(source)
    judged = F.filter("open", lambda c: clear(c) & (model.margin(c["x"]) >= F.lit(model.threshold)))
    chosen = F.array_sort(F.transform(judged, lambda c: F.struct(c["start"].alias("start"), (-c["end"]).alias("back"), c["kind"].alias("kind"))))
    none = F.slice("base", 1, 0)
    span = lambda c: F.struct(c["start"].alias("start"), c["kind"].alias("kind"), (-c["back"]).alias("end"))
    apart = F.aggregate(
        chosen, F.struct(F.lit(-1).alias("at"), none.alias("out")),
        lambda s, c: F.when(c["start"] >= s["at"], F.struct((-c["back"]).alias("at"), F.array_append(s["out"], span(c)).alias("out"))).otherwise(s),
        lambda s: s["out"],
    )
    return staged.select("doc_id", "base", F.array_sort(F.concat("base", apart)).alias("spans"))


def _listed(spans: Column) -> Column:
    names = F.array(*map(F.lit, KINDS))
    return F.array_join(F.transform(spans, lambda s: F.concat_ws(":", F.get(names, s["kind"]), s["start"].cast("string"), s["end"].cast("string"))), ",")


def digest(found: DataFrame) -> DataFrame:
    """doc_id, n_email, n_ip, n_card, n_phone, base_sha256, spans."""
    of_kind = lambda k: F.filter("base", lambda s: s["kind"] == k)
    counts = [F.size(of_kind(k)).cast("long").alias(f"n_{name}") for k, name in enumerate(KINDS[:4])]
    return found.select("doc_id", *counts, F.sha2(_listed(F.col("base")), 256).alias("base_sha256"), _listed(F.col("spans")).alias("spans"))


def redact(docs: DataFrame, text_col: str = "text", model: Boosted | None = None) -> DataFrame:
    """`docs` with each span's text replaced by its kind in brackets.  Rows are judged on their own: ids play no part."""
    whole = F.struct(*[F.col(f"`{c}`").alias(f"c{k}") for k, c in enumerate(docs.columns)])
    found = personal_data(docs.select(whole.alias("row"), F.col(text_col).alias("text")), "row", "text", model)
    names, text = F.array(*map(F.lit, KINDS)), F.col(f"doc_id.c{docs.columns.index(text_col)}")

    def step(state, s):
        part = F.when(s["start"] >= state["at"], F.concat(state["out"], F.substring(text, state["at"] + 1, s["start"] - state["at"]), F.lit("["), F.get(names, s["kind"]), F.lit("]"))).otherwise(state["out"])
        return F.struct(F.greatest(state["at"], s["end"]).alias("at"), part.alias("out"))

    first = F.array_sort(F.transform("spans", lambda s: F.struct(s["start"].alias("start"), (-s["end"]).alias("back"), s["kind"].alias("kind"))))
    longest = F.transform(first, lambda s: F.struct(s["start"].alias("start"), s["kind"].alias("kind"), (-s["back"]).alias("end")))
    done = F.aggregate(longest, F.struct(F.lit(0).alias("at"), F.lit("").alias("out")), step, lambda s: F.concat(s["out"], F.substring(text, s["at"] + 1, F.length(text))))
    return found.select(*[done.alias(f"c{k}") if c == text_col else F.col(f"doc_id.c{k}") for k, c in enumerate(docs.columns)]).toDF(*docs.columns)
