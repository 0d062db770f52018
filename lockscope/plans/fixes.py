"""Reported cases as pairs of transaction templates, and the fixes as rewrites of them, each diagnosed again after its fix.

A call is a list of transactions, a transaction a list of steps, a step (kind, table, SQL). A fix rewrites calls; what it
leaves is diagnosed like any other trace, so a verdict after a fix is computed and not assumed.
"""

from __future__ import annotations

from collections.abc import Callable
from typing import NamedTuple

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from lockscope.plans import phases, report
from lockscope.plans import workloads as W
from lockscope.plans.lines import TAXED, judged, taxed
from lockscope.plans.locks import Index, parse
from lockscope.plans.solve import Atom

Step = tuple[str, str, str]


class Call(NamedTuple):
    """transactions; guard: an application lock that all of them run under; rising: parameters that are taken in this order."""

    transactions: tuple[tuple[Step, ...], ...]
    guard: str | None = None
    rising: tuple[str, ...] = ()


# fixed values: case, application, calls of either side, pattern, fix
CASES = [
    ("d1", "A", "Register", "Register", "lookup", "f1"),
    ("d2", "A", "Add2", "Add2", "lock row", "f2"),
    ("d3", "A", "Add2,Add3", "Add2,Add3", "new item", "f3"), ("d4", "A", "Add2,Add3", "Add2,Add3", "new item", "f3"),
    ("d5", "A", "Add2,Add3", "Add2,Add3", "write-behind", "f4"), ("d6", "A", "Add2,Add3", "Add2,Add3", "write-behind", "f4"),
    ("d7", "A", "Add2,Add3", "Add2,Add3", "price", "f5"), ("d8", "A", "Add2,Add3", "Add2,Add3", "price", "f5"), ("d9", "A", "Add2,Add3", "Ship", "price", "f5"),
    ("d10", "A", "Ship", "Ship", "address", "f6"),
    ("d11", "A", "Ship", "Ship", "price", "f7"),
    ("d12", "A", "Ship", "Ship", "price", "f8"), ("d13", "A", "Ship", "Ship", "price", "f8"),
    ("d14", "B", "Ship,Checkout", "Ship,Checkout", "upgrade", "f9"), ("d15", "B", "Ship,Checkout", "Checkout", "upgrade", "f9"), ("d16", "B", "Checkout", "Checkout", "upgrade", "f9"),
    ("d17", "B", "Checkout", "Add2,Add3,Ship,Checkout", "row order", "f10"),
    ("d18", "B", "Checkout", "Add2,Add3,Ship,Checkout", "row order", "f11"),
]

INDEXES = [
    Index("customer", "pk", "pri", True, ("id",)), Index("customer", "ux_name", "sec", True, ("name",)),
    Index("cart_lock", "pk", "pri", True, ("id",)),
    Index("item", "pk", "pri", True, ("id",)), Index("item", "ix_order", "sec", False, ("order_id",)),
    Index("charge", "pk", "pri", True, ("id",)), Index("charge", "ix_order", "sec", False, ("order_id",)),
    Index("address", "pk", "pri", True, ("id",)), Index("address", "ix_customer", "sec", False, ("customer_id",)),
    Index("product", "pk", "pri", True, ("id",)),
]


def _look(table: str, column: str) -> Step:
    return "scan", table, f"SELECT * FROM {table} WHERE {column} = :{column}"


def _add(table: str, column: str) -> Step:
    return "insert", table, f"INSERT INTO {table} (id, {column}) VALUES (:new, :{column})"


def _read(parameter: str) -> Step:
    return "read", "product", f"SELECT * FROM product WHERE id = :{parameter}"


def _set(parameter: str) -> Step:
    return "update", "product", f"UPDATE product SET stock = :left WHERE id = :{parameter}"


#: what a call of each pattern issues before any fix
PATTERNS: dict[str, Call] = {
    "lookup": Call(((_look("customer", "name"), _add("customer", "name")),)),
    "lock row": Call(((("scan", "cart_lock", "SELECT * FROM cart_lock WHERE id = :cart"), ("insert", "cart_lock", "INSERT INTO cart_lock (id, held) VALUES (:cart, 1)")),)),
    "new item": Call(((_look("item", "order_id"), _add("item", "order_id")),)),
    # the program adds first, but the write waits for the commit
    "write-behind": Call(((_look("item", "order_id"), _add("item", "order_id")),)),
    "price": Call(((_look("charge", "order_id"), _add("charge", "order_id")),)),
    "address": Call(((_look("address", "customer_id"), _add("address", "customer_id")),)),
    "upgrade": Call(((_read("pid"), _set("pid")),)),
    "row order": Call(((_set("first"), _set("second")),)),
}


#: parameter of either side that names the row which a circle needs on both
ROWS = {
    "lookup": ("name", "name"), "lock row": ("cart", "cart"), "new item": ("order_id", "order_id"), "write-behind": ("order_id", "order_id"), "price": ("order_id", "order_id"),
    "address": ("customer_id", "customer_id"), "upgrade": ("pid", "pid"), "row order": ("first", "second"),
}


def unused_read_dropped(call: Call) -> Call:
    return call._replace(transactions=tuple(tuple(s for s in t if s[0] != "scan") for t in call.transactions))


def merged_to_upsert(call: Call) -> Call:
    """A look for a row and its insert become one statement that inserts or updates."""
    insert = lambda t: next(s for s in t if s[0] == "insert")
    return call._replace(transactions=tuple((("upsert", insert(t)[1], insert(t)[2] + " ON DUPLICATE KEY UPDATE held = 1"),) for t in call.transactions))


def reads_apart(call: Call) -> Call:
    """Every scan in a transaction of its own, before the rest."""
    out: list[tuple[Step, ...]] = []
    for t in call.transactions:
        out += [(s,) for s in t if s[0] == "scan"] + [tuple(s for s in t if s[0] != "scan")]
    return call._replace(transactions=tuple(t for t in out if t))


def writes_first(call: Call) -> Call:
    return call._replace(transactions=tuple(tuple(sorted(t, key=lambda s: s[0] == "scan")) for t in call.transactions))


def serialised(call: Call) -> Call:
    return call._replace(guard="product")


def one_order(call: Call) -> Call:
    return call._replace(rising=("first", "second"))


FIXES: dict[str, Callable[[Call], Call]] = {
    "f1": unused_read_dropped, "f2": merged_to_upsert, "f3": reads_apart, "f4": writes_first, "f5": reads_apart, "f6": writes_first,
    "f7": reads_apart, "f8": reads_apart, "f9": serialised, "f10": one_order, "f11": one_order,
}


def calls(fixed: bool) -> dict[tuple[str, str], Call]:
    """(case, side) -> call, as it is or after its case's fix."""
    return {(d, side): FIXES[fix](PATTERNS[pattern]) if fixed else PATTERNS[pattern] for d, _, _, _, pattern, fix in CASES for side in "LR"}


def _steps() -> list[tuple]:
    """(config, case, side, txn, seq, kind, table, SQL, guard, rising) of all cases without and with their fixes."""
    return [
        (config, d, side, n, seq, *step, call.guard, bool(call.rising))
        for config, fixed in (("none", False), ("fixed", True))
        for (d, side), call in calls(fixed).items()
        for n, t in enumerate(call.transactions, 1)
        for seq, step in enumerate(t, 1)
    ]


def _name(config: str, case: str, side: str) -> str:
    return f"{config}/{case}/{side}"


def _circles(spark: SparkSession) -> tuple[DataFrame, dict[str, phases.Trace]]:
    """Coarse circles between the two sides of each case, without and with its fix, and the traces they are made of."""
    steps = _steps()
    # cases don't meet: each has tables of its own as far as accesses go
    access = spark.createDataFrame([(_name(c, d, s), n, seq, f"{c}/{d}/{table}", kind not in ("scan", "read")) for c, d, s, n, seq, kind, table, *_ in steps], phases.ACCESS)
    traces: dict[str, phases.Trace] = {}
    guards = []
    for config, fixed in (("none", False), ("fixed", True)):
        for (d, side), call in calls(fixed).items():
            given = tuple((1, Atom(a, "<", b, 0)) for a, b in zip(call.rising, call.rising[1:], strict=False))
            for n, t in enumerate(call.transactions, 1):
                name = f"{_name(config, d, side)}.{n}"
                # a scan that comes before its insert finds nothing
                first_insert = next((i for i, s in enumerate(t, 1) if s[0] == "insert"), 0)
                traces[name] = phases.Trace({i: parse(s[2])._replace(empty=s[0] == "scan" and i < first_insert) for i, s in enumerate(t, 1)}, given=given)
                guards.append((name, call.guard))
    pairs = phases.transaction_edges(access)
    cycles = phases.coarse_cycles(phases.conflict_edges(access, pairs)).where(F.substring_index("a", "/", 2) == F.substring_index("b", "/", 2)).where("a like '%/L.%' and b like '%/R.%'")
    held = spark.createDataFrame(guards, "t string, guard string").where("guard is not null")
    together = held.alias("x").join(held.alias("y"), "guard").select(F.col("x.t").alias("a"), F.col("y.t").alias("b"))
    return cycles.join(together, ["a", "b"], "left_anti"), traces


def verdicts(spark: SparkSession, _: str = "") -> DataFrame:
    """(case, fix, before, after): whether a circle between the two sides can be, without and with the fix."""
    cycles, traces = _circles(spark)
    members = F.array(*(F.struct(F.col(s).alias("t"), F.col(f"hold_{s}").alias("hold"), F.col(f"wait_{s}").alias("wait")) for s in "ab"))
    decided = report.as_pairs(report.decide(cycles.select(members.alias("members")), report.packed(spark, traces), INDEXES)).where("verdict <> 'unsat'")
    found = decided.select(F.split("a", "/")[0].alias("config"), F.split("a", "/")[1].alias("case")).distinct()
    cases = spark.createDataFrame([(d, fix) for d, *_, fix in CASES], "case string, fix string")
    of = lambda c, n: found.where(F.col("config") == c).select("case", F.lit(True).alias(n))
    joined = cases.join(of("none", "b"), "case", "left").join(of("fixed", "f"), "case", "left")
    return joined.select("case", "fix", F.coalesce("b", F.lit(False)).alias("before"), F.coalesce("f", F.lit(False)).alias("after"))


def verdicts_by_line(spark: SparkSession, folder: str) -> DataFrame:
    """(case, fix, before, after, n_lines): verdicts where the left side's row has an order line's place as key and the right side's its tax."""
    cycles, traces = _circles(spark)
    patterns = {d: pattern for d, _, _, _, pattern, _ in CASES}

    def decided(row: dict) -> list[tuple]:
        config, case, _ = row["a"].split("/")
        fixed = zip((row["a"], row["b"]), ROWS[patterns[case]], (row["n"], row["m"]), strict=True)
        sides = tuple(traces[t]._replace(given=(*traces[t].given, (1, Atom(name, "=", None, key)))) for t, name, key in fixed)
        met = phases.fine((row["hold_a"], row["wait_a"], row["hold_b"], row["wait_b"]), sides, INDEXES)[0] != "unsat"
        return [(case, config, row["n"], row["m"])] if met else []

    keys = taxed(spark, folder)
    found = judged(cycles.crossJoin(keys), decided, "case string, config string, n int, m int").groupBy("case", "n", "m")
    found = found.agg(*(F.max(F.col("config") == c).alias(name) for c, name in (("none", "b"), ("fixed", "f"))))
    cases = spark.createDataFrame([(d, fix) for d, *_, fix in CASES], "case string, fix string").crossJoin(keys)
    joined = cases.join(found, ["case", "n", "m"], "left").select("case", "fix", F.coalesce("b", F.lit(False)).alias("before"), F.coalesce("f", F.lit(False)).alias("after"), "w")
    return joined.groupBy("case", "fix", "before", "after").agg(F.sum("w").alias("n_lines"))


def catalogue(spark: SparkSession, _: str = "") -> DataFrame:
    return spark.createDataFrame(CASES, "case string, app string, left string, right string, pattern string, fix string")


def fixes_off(spark: SparkSession, _: str = "") -> DataFrame:
    """Cases left with no fix, with all of them, and with all but one."""
    v = verdicts(spark)
    configs = [("none", None), ("all", None), *((f"all but {f}", f) for f in FIXES)]
    each = v.select("*", F.inline(F.array(*(F.struct(F.lit(c).alias("config"), F.lit(off).cast("string").alias("off")) for c, off in configs))))
    left = F.when((F.col("config") == "none") | (F.col("fix") == F.col("off")), F.col("before")).otherwise(F.col("after"))
    return each.groupBy("config").agg(F.count_if(left).alias("cases"))


def orders_by_key(spark: SparkSession, folder: str) -> DataFrame:
    """Pairs of orders that take two shared parts in opposite sequence: as they are, and with every order's parts taken by key."""
    rows = W.access(spark, folder).select("o", "p", "rk")
    by_key = rows.select("o", "p", F.row_number().over(Window.partitionBy("o").orderBy("p")).alias("rk"))
    count = lambda r, name: W.opposite_ranks(r, "o", "p").agg(F.lit(name).alias("config"), F.count("*").alias("n_pairs"))
    return count(rows, "own order").unionByName(count(by_key, "by key"))


def _text(x: object) -> str:
    return "NULL" if x is None else str(x).lower() if isinstance(x, bool) else str(x) if isinstance(x, int) else f"'{x}'"


def _values(rows: list[tuple]) -> str:
    return ", ".join("(" + ", ".join(map(_text, r)) + ")" for r in rows)


#: by rule: a scan stops an insert into its table and an insert a scan, two writes of a row stop each other, a read and a write do; rising keys and a common guard rule a circle out
_RULES = f"""s(config, d, side, txn, seq, kind, tbl, guard, rising) AS (VALUES {_values([(*r[:7], *r[8:]) for r in _steps()])}),
w AS (SELECT x.config, x.d, x.txn AS l, y.txn AS r, x.seq AS sl, y.seq AS sr FROM s x JOIN s y ON x.config = y.config AND x.d = y.d AND x.tbl = y.tbl AND x.side = 'L' AND y.side = 'R'
 AND ((x.kind, y.kind) IN (('scan', 'insert'), ('insert', 'scan'), ('read', 'update'), ('update', 'read'), ('update', 'update'), ('upsert', 'upsert'), ('insert', 'insert'))) AND x.guard IS NULL AND NOT x.rising),
found AS (SELECT DISTINCT p.config, p.d FROM w p JOIN w q ON p.config = q.config AND p.d = q.d AND p.l = q.l AND p.r = q.r AND q.sl < p.sl AND p.sr < q.sr),
v AS (SELECT c.d AS "case", c.fix, EXISTS (SELECT 1 FROM found f WHERE f.d = c.d AND f.config = 'none') AS "before", EXISTS (SELECT 1 FROM found f WHERE f.d = c.d AND f.config = 'fixed') AS "after"
 FROM (VALUES {_values([(d, fix) for d, *_, fix in CASES])}) c(d, fix))"""

TABLE = {
    "t2_case_catalogue": (catalogue, f'SELECT * FROM (VALUES {_values(CASES)}) v("case", app, "left", "right", pattern, fix)'),
    # two point accesses meet on one key only; a look that found nothing holds a gap, into which any other key may go
    "f_all_rewrites": (
        verdicts_by_line,
        f"""WITH {_RULES}, {TAXED}, k(d, pattern) AS (VALUES {_values([(d, pattern) for d, _, _, _, pattern, _ in CASES])}),
 j AS (SELECT "case", fix, "before", "after", pattern NOT IN ('upgrade', 'row order') OR n = m AS meets, w FROM v JOIN k ON k.d = v."case", l)
 SELECT "case", fix, "before" AND meets AS "before", "after" AND meets AS "after", CAST(sum(w) AS BIGINT) AS n_lines FROM j GROUP BY 1, 2, 3, 4""",
    ),
    "w20_fixes_off": (
        fixes_off,
        f"""WITH {_RULES}, c(config, off) AS (VALUES ('none', NULL), ('all', NULL), {_values([(f'all but {f}', f) for f in FIXES])})
 SELECT config, count(*) FILTER (CASE WHEN config = 'none' OR fix = off THEN "before" ELSE "after" END) AS cases FROM v, c GROUP BY 1""",
    ),
}
