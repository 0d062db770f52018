"""Queries over inline cases, one for each rule of the template plane, whose SQL twins state the rule by hand or enumerate."""

from __future__ import annotations

import random
from fractions import Fraction
from functools import reduce

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from lockscope import collect
from lockscope.collect import shop, traces
from lockscope.plans import phases
from lockscope.plans.affine import Affine, Cell, solve_affine, solve_array
from lockscope.plans.lines import LINES, TAXED, judged, lines, taxed
from lockscope.plans.locks import Index, clash, conflict_condition, exclusive_locks, row_condition, shared_locks, whole_condition
from lockscope.plans.solve import Atom, Or, decide, holds, solve_conjunction
from lockscope.plans.statements import parse
from lockscope.plans.template import ACCESSES, EDGES, INDEXES, NAMED, finish_trace
from lockscope.sources import read_table

OPS = ("=", "<>", "<", "<=", ">", ">=")
T = [Index("t", "pk", "pri", True, ("id",)), Index("t", "ux", "sec", True, ("u",)), Index("t", "ix", "sec", False, ("n",)), Index("s", "pk", "pri", True, ("id",))]
KEYS = [i for i in T if i.kind == "pri"]


def _frame(spark: SparkSession, rows: list[tuple], schema: str) -> DataFrame:
    return spark.createDataFrame(rows, schema)


def _values(rows: list[tuple], names: str) -> str:
    show = lambda v: "NULL" if v is None else "'" + v.replace("'", "''") + "'" if isinstance(v, str) else str(v).lower() if isinstance(v, bool) else str(v)
    return f"SELECT * FROM (VALUES {', '.join('(' + ', '.join(map(show, r)) + ')' for r in rows)}) v({names})"


# --- collector -------------------------------------------------------------------------------------------------------


def path_log(spark: SparkSession, folder: str) -> DataFrame:
    """What a region logs for each order line: inside it alone, the branch taken or its negation, with symbols carried through arithmetic and assignment."""
    read = read_table(spark, folder, "lineitem", "l_linenumber", "l_returnflag")
    inputs = read.groupBy(F.col("l_linenumber").alias("n"), F.col("l_returnflag").alias("flag")).agg(F.count("*").alias("w"))

    def logged(row: dict) -> list[tuple]:
        rec = collect.Recorder("worked")
        a = rec.symbol("a", row["n"])
        _ = a > 0  # before the region
        with rec.recording():
            b = a + 1
            _ = b == 8
            _ = a * 2 - b > -5
            _ = rec.symbol("s", row["flag"]) == "N"
        _ = b < 0  # behind it
        return [(n, o, f, row["w"]) for _, n, _, o, f in rec.conditions]

    return judged(inputs, logged, "pc_seq int, origin string, formula string, w long").groupBy("pc_seq", "origin", "formula").agg(F.sum("w").alias("n_lines"))


def suite(spark: SparkSession, _: str) -> DataFrame:
    """Statements, transactions and outcomes of the seven tests, each on what those before it left."""
    runs = collect.run_suite(shop.TESTS, shop.database())
    return collect.frames(spark, runs)[0].groupBy("trace", "outcome").agg(F.count("*").alias("n_statements"), F.countDistinct("txn").alias("n_txns"))


def pruned(spark: SparkSession, _: str) -> DataFrame:
    rows = [("t", n, 1, o, f"f{n}") for n, o in enumerate(("app", "driver", "builtin", "app", "container", "app"), 1)]
    return collect.prune(_frame(spark, rows, collect.CONDITIONS)).select("pc_seq", "origin", "formula")


def models(spark: SparkSession, _: str) -> DataFrame:
    """Numbers are exact, text knows equality, an opaque call gives a fresh symbol."""
    rec = collect.Recorder("m")
    with rec.recording():
        tenth = rec.symbol("x", Fraction(1, 10))
        rows = [("tenth three times", bool(tenth + tenth + tenth == Fraction(3, 10))), ("text", bool(rec.symbol("s", "a") == "a")), ("fresh", "fresh1" in rec.opaque("builtin", lambda v: v * v, rec.symbol("y", 3)).terms)]
    return _frame(spark, rows, "model string, holds boolean")


def result_cells(spark: SparkSession, folder: str) -> DataFrame:
    """Every fetched value of every order's lines under its symbol: statement, row, column."""
    li = read_table(spark, folder, "lineitem", "l_orderkey", "l_partkey", "l_linenumber", "l_quantity").distinct()
    rows = li.withColumn("row_no", F.row_number().over(Window.partitionBy("l_orderkey").orderBy("l_linenumber", "l_partkey", "l_quantity")))
    cells = rows.select("l_orderkey", "row_no", F.col("l_partkey").cast("double").alias("c1"), F.col("l_quantity").alias("c2")).unpivot(["l_orderkey", "row_no"], ["c1", "c2"], "position", "value")
    return cells.select("l_orderkey", F.concat(F.lit("q1.r"), "row_no", F.lit("."), "position").alias("symbol"), "value")


def containers(spark: SparkSession, folder: str) -> DataFrame:
    """Sets of three key sorts (whole number, float, text) as maps of a key to itself: what each operation tells, by sort."""
    e = read_table(spark, folder, "events", "event_id", "user_id", "event_type", "value", "props")
    keys = {"int": F.get_json_object("props", "$.k"), "float": F.round("value", 0).cast("string"), "text": F.col("event_type")}
    out = None
    for sort, key in keys.items():
        op = F.when(F.col("event_id") % 3 == 0, "get").when(F.col("event_id") % 3 == 1, "put").otherwise("remove")
        t = e.select("event_id", "user_id", key.alias("key"), op.alias("op"))
        change = F.when(F.col("op") == "put", True).when(F.col("op") == "remove", False)
        hit = F.coalesce(F.last(change, ignorenulls=True).over(Window.partitionBy("user_id", "key").orderBy("event_id").rowsBetween(Window.unboundedPreceding, -1)), F.lit(False))
        n = t.select(F.lit(sort).alias("sort"), "op", hit.alias("hit")).groupBy("sort", "op", "hit").agg(F.count("*").alias("n"))
        out = n if out is None else out.unionByName(n)
    return out


CONTAINERS_SQL = """WITH e AS (SELECT event_id, user_id, CASE event_id % 3 WHEN 0 THEN 'get' WHEN 1 THEN 'put' ELSE 'remove' END AS op, event_type, CAST(json_extract(props, '$.k') AS VARCHAR) AS k, round(value, 0) AS v FROM events),
u AS (SELECT 'int' AS sort, k AS key, * FROM e UNION ALL SELECT 'float', CAST(v AS VARCHAR), * FROM e UNION ALL SELECT 'text', event_type, * FROM e),
h AS (SELECT sort, op, coalesce(last_value(CASE op WHEN 'put' THEN true WHEN 'remove' THEN false END IGNORE NULLS) OVER (PARTITION BY sort, user_id, key ORDER BY event_id ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), false) AS hit FROM u)
SELECT sort, op, hit, count(*) AS n FROM h GROUP BY 1, 2, 3"""


def instances(spark: SparkSession, _: str) -> DataFrame:
    """Two instances of each trace, names told apart by a number."""
    a = _frame(spark, ACCESSES, phases.ACCESS).select("trace", "seq").distinct()
    return a.crossJoin(F.broadcast(spark.range(1, 3).withColumnRenamed("id", "n"))).select(F.concat_ws("#", "trace", "n").alias("instance"), "seq")


# --- graphs ----------------------------------------------------------------------------------------------------------


def _edges(spark: SparkSession) -> DataFrame:
    return phases.conflict_edges(_frame(spark, ACCESSES, phases.ACCESS))


def three_cycles(spark: SparkSession, _: str) -> DataFrame:
    return phases.transaction_cycles(phases.transaction_edges(_frame(spark, ACCESSES, phases.ACCESS)), 3)


def three_circles(spark: SparkSession, _: str) -> DataFrame:
    """Circles of three instances, least rotation, as text."""
    m = phases.deadlock_cycles(_edges(spark), 3)
    return m.select(F.array_join(F.transform("members", lambda x: F.concat(x["t"], F.lit(":"), x["hold"].cast("string"), F.lit(">"), x["wait"].cast("string"))), " ").alias("circle"))


THREE_SQL = f"""WITH {EDGES}, d AS (SELECT a AS u, sa AS w, b AS v, sb AS h FROM g UNION SELECT b, sb, a, sa FROM g),
p AS (SELECT [{{'t': x.u, 'hold': z.h, 'wait': x.w}}, {{'t': y.u, 'hold': x.h, 'wait': y.w}}, {{'t': z.u, 'hold': y.h, 'wait': z.w}}] AS m FROM d x JOIN d y ON y.u = x.v AND x.h < y.w JOIN d z ON z.u = y.v AND y.h < z.w AND z.v = x.u AND z.h < x.w
 WHERE NOT (x.u = y.u AND y.u = z.u)), q AS (SELECT DISTINCT least(m, [m[2], m[3], m[1]], [m[3], m[1], m[2]]) AS m FROM p)
SELECT array_to_string(list_transform(m, lambda x: x.t || ':' || x.hold || '>' || x.wait), ' ') AS circle FROM q"""


def canonical(spark: SparkSession, _: str) -> DataFrame:
    """Rotations of a circle are one; its mirror image is another."""
    rows = [([a, b, c],) for a in "abc" for b in "abc" for c in "abc" if len({a, b, c}) > 1]
    return _frame(spark, rows, "m array<string>").select(F.array_join(phases.rotated(F.col("m")), "").alias("circle")).groupBy("circle").agg(F.count("*").alias("n"))


def cut_off(spark: SparkSession, _: str) -> DataFrame:
    """Path conditions of each side of a coarse cycle up to the statement it waits at."""
    cycles = phases.coarse_cycles(_edges(spark))
    conditions = _frame(spark, [("finish.1", 4, "order_id <> -1"), ("finish.1", 6, "stock >= quantity"), ("finish.1", 7, "left > 0"), ("add.1", 1, "cart > 0"), ("add.1", 4, "done")], "t string, before_stmt_seq int, formula string")
    sides = [cycles.select(F.concat_ws("/", "a", "b", "hold_a", "wait_a", "hold_b", "wait_b").alias("cycle"), F.col(s).alias("t"), F.col(f"wait_{s}").alias("last")) for s in "ab"]
    both = sides[0].unionByName(sides[1])
    return both.join(conditions, "t").where("before_stmt_seq <= last").select("cycle", "t", "formula").distinct()


CUT_SQL = f"""WITH {EDGES}, c AS (SELECT x.a, x.b, y.sa AS hold_a, x.sa AS wait_a, x.sb AS hold_b, y.sb AS wait_b FROM g x JOIN g y ON x.a = y.a AND x.b = y.b AND y.sa < x.sa AND x.sb < y.sb WHERE x.a < x.b OR (y.sa, x.sa) <= (x.sb, y.sb)),
k(t, before, formula) AS (VALUES ('finish.1', 4, 'order_id <> -1'), ('finish.1', 6, 'stock >= quantity'), ('finish.1', 7, 'left > 0'), ('add.1', 1, 'cart > 0'), ('add.1', 4, 'done')),
sd AS (SELECT a || '/' || b || '/' || hold_a || '/' || wait_a || '/' || hold_b || '/' || wait_b AS cycle, unnest([{{'t': a, 'l': wait_a}}, {{'t': b, 'l': wait_b}}], recursive := true) FROM c)
SELECT DISTINCT cycle, sd.t, formula FROM sd JOIN k ON k.t = sd.t AND before <= l"""


# --- statements and locks --------------------------------------------------------------------------------------------

TEMPLATES = {
    1: ("SELECT * FROM t WHERE id = ? AND (n < 3 OR u IS NULL)", "select|id = p1|2"),
    2: ("SELECT a.id FROM t a JOIN s b ON b.id = a.n + 1 WHERE a.u = -4 ORDER BY a.id", "select|id = n + 1; u = -4|0"),
    3: ("INSERT INTO t (id, u) VALUES (:x, 'o''k') ON DUPLICATE KEY UPDATE u = 1", "upsert|id = x; u = o'k|0"),
    4: ("UPDATE t SET n = n + 1, u = f(1, 2) WHERE n BETWEEN 2 AND 5", "update|n >= 2; n <= 5|0"),
    5: ("DELETE FROM t WHERE n IN (1, 2, 3)", "delete||3"),
    6: ("SELECT * FROM t a LEFT JOIN s b ON b.id = a.id", "refused"),
    7: ("SELECT * FROM t WHERE n + u = 3", "refused"),
    8: ("SELECT * FROM t WHERE n LIKE 'a'", "refused"),
}


def front_end(spark: SparkSession, _: str) -> DataFrame:
    """Templates as kind, what always holds, and the number of alternatives of the rest; what lies outside is refused."""
    rows = []
    for n, (sql, _) in TEMPLATES.items():
        try:
            s = parse(sql)
        except ValueError:
            rows.append((n, "refused"))
            continue
        term = lambda p: f"{p.column} {p.op} {p.value[-1]}" + (f" {'-' if p.plus < 0 else '+'} {abs(p.plus)}" if p.plus else "")
        rows.append((n, f"{s.kind}|{'; '.join(map(term, s.predicates))}|{sum(map(len, s.remainder))}"))
    return _frame(spark, rows, "id int, shape string")


LOCK_CASES = [
    ("unique point", "SELECT * FROM t WHERE id = :a", {}, ["pk/row/S"]), ("unique range", "SELECT * FROM t WHERE id > :a", {}, ["pk/range/S"]),
    ("unique secondary", "SELECT * FROM t WHERE u = :a", {}, ["ux/row/S", "pk/row/S"]), ("plain secondary", "SELECT * FROM t WHERE n = :a", {}, ["ix/range/S", "pk/row/S"]),
    ("nothing found", "SELECT * FROM t WHERE u = :a", {"empty": True}, ["ux/range/S"]), ("no index", "SELECT * FROM t WHERE other = :a", {}, ["table/table/S"]),
    ("another table", "SELECT * FROM s WHERE id = :a", {}, []), ("told by a plan", "SELECT * FROM t WHERE u = :a AND n = :b", {"plan": {"t": "ix"}}, ["ix/range/S", "pk/row/S"]),
    ("a plan that scans", "SELECT * FROM t WHERE u = :a", {"plan": {"t": None}}, ["table/table/S"]), ("unselective", "SELECT * FROM t WHERE n = :a", {"shares": {"ix": 0.5}, "most": 0.3}, ["table/table/S"]),
    ("update of an index", "UPDATE t SET n = :a WHERE id = :b", {"write": True}, ["pk/row/X", "ix/range/X"]), ("update of none", "UPDATE t SET other = 1 WHERE id = :b", {"write": True}, ["pk/row/X"]),
    ("insert", "INSERT INTO t (id, u) VALUES (:a, :b)", {"write": True}, ["pk/row/X", "ux/row/X", "ix/range/X"]), ("delete", "DELETE FROM t WHERE u = 3", {"write": True}, ["pk/row/X", "ux/row/X", "ix/range/X"]),
    ("upsert", "INSERT INTO t (id) VALUES (:a) ON CONFLICT (id) DO UPDATE SET n = 1", {"write": True}, ["pk/row/X", "ux/row/X", "ix/range/X"]), ("read of an insert", "INSERT INTO t (id, n) VALUES (:a, :b)", {}, ["pk/row/S"]),
]


def lock_cases(spark: SparkSession, _: str, write: bool) -> DataFrame:
    """Locks on table t by case: what reading takes, or what writing does."""
    rows = []
    for name, sql, known, _ in LOCK_CASES:
        known = dict(known)
        if known.pop("write", False) != write:
            continue
        s = parse(sql)._replace(empty=known.pop("empty", False))
        found = exclusive_locks(s, "t", T) if write else shared_locks(s, "t", T, **known)
        rows += [(name, f"{x.index or 'table'}/{x.granularity}/{x.mode}") for x in found]
    return _frame(spark, rows, "name string, lock string")


def lock_conflicts(spark: SparkSession, _: str) -> DataFrame:
    """Which locks of a plain reader, a scan, an update and a delete exclude each other."""
    held = {"point": shared_locks(parse("SELECT * FROM t WHERE id = 1"), "t", T), "scan": shared_locks(parse("SELECT * FROM t WHERE other = 1"), "t", T), "update": exclusive_locks(parse("UPDATE t SET n = 1 WHERE id = 1"), "t", T), "range": shared_locks(parse("SELECT * FROM t WHERE n > 1")._replace(empty=True), "t", T)}
    return _frame(spark, [(a, b, any(clash(x, y) for x in held[a] for y in held[b])) for a in held for b in held if a < b], "a string, b string, clash boolean")


# --- conditions, against enumeration ---------------------------------------------------------------------------------

_names = lambda f: sorted({v for x in f for v in ((x.left, x.right) if isinstance(x, Atom) else ()) if v})


def association(spark: SparkSession, folder: str) -> DataFrame:
    """A reader that fetched ids 1 and 3 against writers of id v, v being a line's quantity less its place: they meet where v is one of them; an empty read meets nobody by row."""

    def met(row: dict) -> list[tuple]:
        reader, writer = parse("SELECT * FROM t WHERE id > 0"), parse("UPDATE t SET other = 1 WHERE id = :v")
        out = []
        for case, results in (("two rows", ((("t", "id", "x1"),), (("t", "id", "x3"),))), ("not recorded", None), ("no rows", ())):
            needed = row_condition(reader, writer, "t", ("1", "2"), "r", {}, results, 1)
            fixed = [Atom("1.x1", "=", None, 1), Atom("1.x3", "=", None, 3), Atom("2.v", "=", None, row["v"])]
            out.append((case, row["v"], decide([*needed, *fixed])[0], row["w"]))
        return out

    writers = lines(spark, folder).groupBy((F.col("q") - F.col("n")).alias("v")).agg(F.sum("w").alias("w"))
    return judged(writers, met, "kind string, v int, verdict string, n_lines long")


def aliases_of(spark: SparkSession, folder: str) -> DataFrame:
    """A reader with two aliases of a table, its key a line's place: a writer of a row and value, by quantity and discount, may meet either."""
    read = read_table(spark, folder, "lineitem", "l_linenumber", "l_quantity", "l_discount")
    asked = read.groupBy(F.col("l_linenumber").alias("k"), F.col("l_quantity").cast("int").alias("v"), F.round(F.col("l_discount") * 100).cast("int").alias("m")).agg(F.count("*").alias("w"))

    def met(row: dict) -> list[tuple]:
        reader, writer = parse("SELECT * FROM t x JOIN t y ON y.n = x.id WHERE x.id = :k"), parse("UPDATE t SET other = 1 WHERE id = :v AND n = :m")
        needed = row_condition(reader, writer, "t", ("1", "2"), "r", {}, None, 1)
        given = [*(Atom(f"{side}.{c}", "=", None, row[c]) for side, c in (("1", "k"), ("2", "v"), ("2", "m"))), Atom("r.x.n", "=", None, 1), Atom("r.y.id", "=", None, 2)]
        return [(row["k"], row["v"], row["m"], decide([*needed, *given])[0], row["w"])]

    return judged(asked, met, "k int, v int, m int, verdict string, n_lines long")


def unified_reader(spark: SparkSession, folder: str) -> DataFrame:
    """A reader's whole condition, with a line's place and quantity as constants of its alternatives."""

    def terms(row: dict) -> list[tuple]:
        s = parse(f"SELECT * FROM t a JOIN s b ON b.id = a.n WHERE a.id = :k AND (a.u = {row['n']} OR a.u = {row['q']})")
        return [(f"{x.left} {x.op} {x.right or x.const}" if isinstance(x, Atom) else " or ".join(f"{o[0].left} {o[0].op} {o[0].const}" for o in x.options), row["w"]) for x in whole_condition(s, lambda a: f"r.{a}", "1", {})]

    return judged(lines(spark, folder), terms, "term string, w long").groupBy("term").agg(F.sum("w").alias("n_lines"))


def range_conflicts(spark: SparkSession, folder: str) -> DataFrame:
    """A read of n < c that found nothing against inserts of n = v, c a line's quantity and v its place, keys 0 to 6 around both: the insert waits if some neighbour may cover it."""

    def met(row: dict) -> list[tuple]:
        reader, writer = parse("SELECT * FROM t WHERE n < :c")._replace(empty=True), parse("INSERT INTO t (id, n) VALUES (:i, :v)")
        options = conflict_condition(reader, writer, "t", T, ("1", "2"), "r")
        bounds = [Atom(n, op, None, b) for n in ("r.t.low0", "r.t.high0") for op, b in ((">=", 0), ("<=", 6))]
        return [(row["q"], row["n"], decide([Or(tuple(map(tuple, options))), *bounds, Atom("1.c", "=", None, row["q"]), Atom("2.v", "=", None, row["n"])])[0], row["w"])]

    return judged(lines(spark, folder), met, "c int, v int, verdict string, n_lines long")


def ablations(spark: SparkSession, folder: str) -> DataFrame:
    """Each precision switched off: the finish order on two parts, numbered by a line's place and tax, and under guards that may contradict, by grain and use of the path."""

    def verdicts(row: dict) -> list[tuple]:
        n, m = row["n"], row["m"]
        less, least, enough = Atom("stock", "<", None, n), Atom("stock", ">=", None, m), Atom("stock", ">=", "quantity", 0)
        cases = {"two parts": (finish_trace(enough, part=n), finish_trace(enough, part=m)), "two guards": (finish_trace(less, least),) * 2, "own guard": (finish_trace(enough),) * 2}
        # on tables, what a parameter stands for still holds, but relates to no row
        return [(name, grain, use, decide(phases.formula((4, 6, 4, 6), t, INDEXES, use, grain=grain))[0], row["w"]) for name, t in cases.items() for grain in ("lock", "table") for use in (True, False)]

    found = judged(taxed(spark, folder), verdicts, "name string, grain string, use_path boolean, verdict string, w long")
    return found.groupBy("name", "grain", "use_path", "verdict").agg(F.sum("w").alias("n_lines"))


# --- decision procedure, against enumeration over small domains ------------------------------------------------------


def _systems(seed: int, count: int, ops: tuple = OPS) -> list[list[Atom]]:
    rng = random.Random(seed)
    return [[Atom(rng.choice("xyz"), rng.choice(ops), rng.choice([None, "x", "y", "z"]), rng.randint(-1, 3)) for _ in range(rng.randint(2, 6))] for _ in range(count)]


DOMAIN = [Atom(n, op, None, c) for n in "xyz" for op, c in ((">=", 0), ("<=", 3))]
DIFFERENCES, BOUNDS = _systems(1, 80), [[a._replace(right=None) for a in s] for s in _systems(2, 60, ("=", "<", "<=", ">", ">="))]


def _atom_sql(systems: list[list[Atom]]) -> str:
    """Verdicts by trying every x, y and z from 0 to 3."""
    rows = ", ".join(f"({i}, '{a.left}', '{a.op}', {repr(a.right) if a.right else 'NULL'}, {a.const})" for i, s in enumerate(systems) for a in s)
    side = "CASE {} WHEN 'x' THEN x WHEN 'y' THEN y WHEN 'z' THEN z ELSE 0 END"
    test = "CASE op WHEN '=' THEN l = r WHEN '<>' THEN l <> r WHEN '<' THEN l < r WHEN '<=' THEN l <= r WHEN '>' THEN l > r ELSE l >= r END"
    return f"""WITH a(id, v, op, w, c) AS (VALUES {rows}), n AS (SELECT unnest(range(0, 4)) AS i), d AS (SELECT p.i AS x, q.i AS y, s.i AS z FROM n p, n q, n s),
 e AS (SELECT id, x, y, z, op, {side.format('v')} AS l, {side.format('w')} + c AS r FROM a, d), k AS (SELECT id, x, y, z, bool_and({test}) AS ok FROM e GROUP BY 1, 2, 3, 4)
 SELECT id, CASE WHEN bool_or(ok) THEN 'sat' ELSE 'unsat' END AS verdict FROM k GROUP BY 1"""


def difference_verdicts(spark: SparkSession, _: str) -> DataFrame:
    return _frame(spark, [(i, solve_conjunction(s + DOMAIN)[0]) for i, s in enumerate(DIFFERENCES)], "id int, verdict string")


def bounds_tier(spark: SparkSession, _: str) -> DataFrame:
    """Systems of bounds alone, decided without Python: the greatest lower and least upper bound of each integer variable."""
    atoms = _frame(spark, [(i, a.left, a.op, int(a.const)) for i, s in enumerate(BOUNDS) for a in s + DOMAIN], "id int, v string, op string, c int")
    low = F.when(F.col("op").isin("=", ">="), F.col("c")).when(F.col("op") == ">", F.col("c") + 1)
    high = F.when(F.col("op").isin("=", "<="), F.col("c")).when(F.col("op") == "<", F.col("c") - 1)
    each = atoms.groupBy("id", "v").agg((F.max(low) <= F.min(high)).alias("ok"))
    return each.groupBy("id").agg(F.when(F.bool_and("ok"), "sat").otherwise("unsat").alias("verdict"))


def affine_verdicts(spark: SparkSession, _: str) -> DataFrame:
    """2x + 3y = c with x, y from 0 to 3."""
    box = [Affine(((n, 1),), op, c) for n in "xy" for op, c in ((">=", 0), ("<=", 3))]
    return _frame(spark, [(c, solve_affine([Affine((("x", 2), ("y", 3)), "=", c), *box], "xy")[0]) for c in range(18)], "c int, verdict string")


def text_verdicts(spark: SparkSession, _: str) -> DataFrame:
    """a = p, b = q, a <op> b over two texts."""
    s = lambda left, op, right, c="": Atom(left, op, right, c, "str")
    return _frame(spark, [(p, q, op, solve_conjunction([s("a", "=", None, p), s("b", "=", None, q), s("a", op, "b")])[0]) for p in "uv" for q in "uv" for op in ("=", "<>")], "p string, q string, op string, verdict string")


def array_verdicts(spark: SparkSession, _: str) -> DataFrame:
    """Key 1 is put in, key 2 taken out, then key k reads as r."""
    steps = lambda k, r: [Cell("write", 1, True, True), Cell("write", 2, False, True), Cell("read", k, r, True)]
    return _frame(spark, [(k, r, solve_array(steps(k, r))[0]) for k in (1, 2, 3) for r in (True, False)], "k int, r boolean, verdict string")


def witnesses(spark: SparkSession, _: str) -> DataFrame:
    """Every satisfiable system's assignment, evaluated again; and mixed sorts: an integer stays one beside a rational."""
    found = [(s, solve_conjunction(s + DOMAIN)) for s in DIFFERENCES]
    sat = [all(holds(a, m) for a in s + DOMAIN) for s, (v, m) in found if v == "sat"]
    mixed = [Atom("x", ">", None, 0), Atom("x", "<", None, 1), Atom("r", ">", None, 0, "real")]
    between = [Atom("x", ">", None, 0, "real"), Atom("x", "<", None, 1, "real")]
    null = [Atom("n", "is null", None, 0), Atom("n", ">", None, 3)]
    rows = [("all witnesses hold", str(all(sat)).lower()), ("integer between 0 and 1", solve_conjunction(mixed)[0]), ("rational between 0 and 1", solve_conjunction(between)[0]), ("null compared", solve_conjunction(null)[0]), ("twice the same", solve_conjunction([*mixed[:1], *mixed[:1]])[0]), ("either side", decide([Or(((mixed[0],), (mixed[1],))), Atom("x", "=", None, 0)])[0])]
    return _frame(spark, rows, "name string, verdict string")


def effort(spark: SparkSession, folder: str) -> DataFrame:
    """Solver effort of a system an order line, over three integers from 0 to 3 apart by its place and quantity: comparisons and verdicts."""

    def solved(row: dict) -> list[tuple]:
        system = line_system(row["n"], row["q"])
        return [(solve_conjunction(system + DOMAIN)[0], row["w"], row["w"] * len(system))]

    return judged(lines(spark, folder), solved, "verdict string, w long, atoms long").groupBy("verdict").agg(F.sum("w").alias("systems"), F.sum("atoms").alias("atoms"))


def line_system(n: int, q: int) -> list[Atom]:
    own = [Atom("x", ">=", "z", n - 4), Atom("y", "=", "x", n - 3), Atom("z", "<", "y", q - 25)]
    return own if n <= 3 else [*own, Atom("x", "<>", "z", 0)]


SHOP_INDEXES = [
    Index("customer", "pk", "pri", True, ("id",)), Index("customer", "ux_name", "sec", True, ("name",)), Index("part", "pk", "pri", True, ("id",)),
    Index("cart", "pk", "pri", True, ("id",)), Index("cart", "ix_customer", "sec", False, ("customer",)), Index("item", "pk", "pri", True, ("id",)), Index("item", "ix_cart", "sec", False, ("cart",)),
]
#: what the seven tests access, read off their code: (transaction, statement, table, write)
SHOP_ACCESSES = [
    ("register.1", 1, "customer", False), ("register.1", 2, "customer", True),
    ("add1.1", 1, "cart", False), ("add1.1", 2, "cart", True), ("add1.1", 3, "cart", False), ("add1.1", 4, "part", False), ("add1.1", 5, "item", True),
    ("add2.1", 1, "cart", False), ("add2.1", 2, "part", False), ("add2.1", 3, "item", True),
    ("add3.1", 1, "cart", False), ("add3.1", 2, "part", False),
    ("ship.1", 1, "item", False), ("ship.1", 1, "part", False), ("ship.1", 2, "cart", True),
    ("payment.1", 1, "customer", False), ("payment.1", 2, "customer", True),
    ("checkout.1", 1, "item", False), ("checkout.1", 1, "part", False), ("checkout.1", 2, "part", True), ("checkout.1", 3, "part", True),
]


def collected_phases(spark: SparkSession, _: str) -> DataFrame:
    """Rows that the search leaves of the seven tests' own traces, up to coarse circles."""
    found = traces.diagnose(spark, collect.run_suite(shop.TESTS, shop.database()), SHOP_INDEXES, sorts={("customer", "name"): "str", ("cart", "status"): "str"})
    return reduce(DataFrame.unionByName, [found[n].agg(F.lit(n).alias("phase"), F.count("*").alias("n")) for n in ("pairs", "edges", "kept", "cycles")])


_SHOP = f"""s(t, seq, tbl, w) AS (VALUES {", ".join(f"('{t}', {n}, '{x}', {str(w).lower()})" for t, n, x, w in SHOP_ACCESSES)}),
e AS (SELECT x.t AS a, y.t AS b, x.seq AS sa, y.seq AS sb, x.tbl FROM s x JOIN s y ON x.tbl = y.tbl AND x.t <= y.t AND (x.w OR y.w)), g AS (SELECT DISTINCT a, b, sa, sb FROM e)"""

_ids = lambda rows: _values(rows, "name, lock")
_locks_sql = lambda write: _ids([(n, x) for n, _, k, locks in LOCK_CASES if bool(k.get("write")) == write for x in locks])

TABLE = {
    "m04_path_log": (path_log, """SELECT 1 AS pc_seq, 'app' AS origin, CASE WHEN l_linenumber = 7 THEN 'a = 7' ELSE 'a <> 7' END AS formula, count(*) AS n_lines FROM lineitem GROUP BY 3
 UNION ALL SELECT 2, 'app', CASE WHEN l_linenumber > -4 THEN 'a > -4' ELSE 'a <= -4' END AS f, count(*) FROM lineitem GROUP BY f
 UNION ALL SELECT 3, 'app', CASE WHEN l_returnflag = 'N' THEN 's = ''N''' ELSE 's <> ''N''' END AS f, count(*) FROM lineitem GROUP BY f"""),
    "m05_result_cells": (result_cells, """WITH l AS (SELECT DISTINCT l_orderkey, l_partkey, l_linenumber, l_quantity FROM lineitem), r AS (SELECT *, row_number() OVER (PARTITION BY l_orderkey ORDER BY l_linenumber, l_partkey, l_quantity) AS n FROM l)
 SELECT l_orderkey, 'q1.r' || n || '.c1' AS symbol, CAST(l_partkey AS DOUBLE) AS value FROM r UNION ALL SELECT l_orderkey, 'q1.r' || n || '.c2', l_quantity FROM r"""),
    "m07_pc_pruning": (pruned, _values([(1, "app", "f1"), (4, "app", "f4"), (6, "app", "f6")], "pc_seq, origin, formula")),
    "m08_value_models": (models, _values([("tenth three times", True), ("text", True), ("fresh", True)], "model, holds")),
    "m13_set_key_sorts": (containers, CONTAINERS_SQL),
    "m15_suite_state": (suite, "SELECT trace, 'commit' AS outcome, n::BIGINT AS n_statements, 1::BIGINT AS n_txns FROM (VALUES ('register', 2), ('add1', 5), ('add2', 3), ('add3', 2), ('ship', 2), ('payment', 2), ('checkout', 3)) v(trace, n)"),
    "m16_instances": (instances, f"WITH {NAMED} SELECT DISTINCT split_part(t, '.', 1) || '#' || k AS instance, seq FROM n, (VALUES (1), (2)) v(k)"),
    "m21_txn_cycles_k3": (three_cycles, f"WITH {EDGES}, q AS (SELECT DISTINCT a, b FROM e) SELECT x.a || '>' || x.b || '>' || y.b AS cycle FROM q x JOIN q y ON y.a = x.b JOIN q z ON z.a = x.a AND z.b = y.b WHERE x.a < y.b"),
    "m28_collected_phases": (
        collected_phases,
        f"""WITH {_SHOP} SELECT 'pairs' AS phase, count(*) AS n FROM (SELECT DISTINCT a, b FROM e) UNION ALL SELECT 'edges', count(*) FROM e
 UNION ALL SELECT 'kept', count(*) FROM s WHERE (t, seq) IN (SELECT (a, sa) FROM e UNION SELECT (b, sb) FROM e)
 UNION ALL SELECT 'cycles', count(*) FROM g x JOIN g y ON x.a = y.a AND x.b = y.b AND y.sa < x.sa AND x.sb < y.sb WHERE x.a < x.b OR (y.sa, x.sa) <= (x.sb, y.sb)""",
    ),
    "m22_canonical": (canonical, "WITH n(i) AS (VALUES ('a'), ('b'), ('c')), c AS (SELECT x.i AS p, y.i AS q, z.i AS r FROM n x, n y, n z WHERE NOT (x.i = y.i AND y.i = z.i)) SELECT least(p || q || r, q || r || p, r || p || q) AS circle, count(*) AS n FROM c GROUP BY 1"),
    "m23_coarse_cycles_k3": (three_circles, THREE_SQL),
    "m27_pc_cutoff": (cut_off, CUT_SQL),
    "m29_front_end": (front_end, _values([(n, w) for n, (_, w) in TEMPLATES.items()], "id, shape")),
    "m33_reader_locks": (lambda s, d: lock_cases(s, d, False), _locks_sql(False)),
    "m39_exclusive_locks": (lambda s, d: lock_cases(s, d, True), _locks_sql(True)),
    "m39a_lock_conflicts": (lock_conflicts, _values([("point", "scan", False), ("point", "update", True), ("point", "range", False), ("scan", "update", True), ("range", "scan", False), ("range", "update", True)], "a, b, clash")),
    "c01_unified_reader": (unified_reader, f"WITH {LINES} SELECT term, CAST(sum(w) AS BIGINT) AS n_lines FROM (SELECT unnest(['r.b.id = r.a.n', 'r.a.id = 1.k', 'r.a.u = ' || n || ' or r.a.u = ' || q]) AS term, w FROM l) GROUP BY 1"),
    # either alias: x is row k whose n is 1; y is row 2, whose n is the reader's own x.id
    "c02_alias_disjunction": (aliases_of, "SELECT k, v, m, CASE WHEN (v = k AND m = 1) OR (v = 2 AND m = k) THEN 'sat' ELSE 'unsat' END AS verdict, count(*) AS n_lines FROM (SELECT l_linenumber AS k, CAST(l_quantity AS INTEGER) AS v, CAST(round(l_discount * 100) AS INTEGER) AS m FROM lineitem) GROUP BY 1, 2, 3"),
    "c03_association": (association, f"WITH {LINES} SELECT kind, q - n AS v, CASE WHEN q - n > 0 AND (kind = 'not recorded' OR (kind = 'two rows' AND q - n IN (1, 3))) THEN 'sat' ELSE 'unsat' END AS verdict, CAST(sum(w) AS BIGINT) AS n_lines FROM l, (VALUES ('two rows'), ('not recorded'), ('no rows')) k(kind) GROUP BY 1, 2, 3"),
    "c06_range_conflicts": (range_conflicts, f"WITH {LINES} SELECT q AS c, n AS v, CASE WHEN bool_or(n <= h AND h >= q) THEN 'sat' ELSE 'unsat' END AS verdict, any_value(w) AS n_lines FROM l, range(0, 7) r(h) GROUP BY 1, 2"),
    "c09_ablations": (ablations, f"""WITH {TAXED} SELECT name, grain, use_path, CASE WHEN (name = 'two parts' AND grain = 'lock' AND n <> m) OR (name = 'two guards' AND use_path AND m >= n) THEN 'unsat' ELSE 'sat' END AS verdict, CAST(sum(w) AS BIGINT) AS n_lines
 FROM l, (VALUES ('two parts'), ('two guards'), ('own guard')) a(name), (VALUES ('lock'), ('table')) g(grain), (VALUES (true), (false)) u(use_path) GROUP BY 1, 2, 3, 4"""),
    "s02_bounds": (bounds_tier, _atom_sql(BOUNDS)),
    "s03_difference_enum": (difference_verdicts, _atom_sql(DIFFERENCES)),
    "s04_affine_enum": (affine_verdicts, "WITH n AS (SELECT unnest(range(0, 4)) AS i) SELECT CAST(c AS INTEGER) AS c, CASE WHEN EXISTS (SELECT 1 FROM n x, n y WHERE 2 * x.i + 3 * y.i = c) THEN 'sat' ELSE 'unsat' END AS verdict FROM range(0, 18) r(c)"),
    "s05_text_enum": (text_verdicts, "WITH t(i) AS (VALUES ('u'), ('v')) SELECT p.i AS p, q.i AS q, op, CASE WHEN (p.i = q.i) = (op = '=') THEN 'sat' ELSE 'unsat' END AS verdict FROM t p, t q, (VALUES ('='), ('<>')) o(op)"),
    "s06_array_enum": (array_verdicts, "SELECT k, r, CASE WHEN k = 3 OR (k = 1) = r THEN 'sat' ELSE 'unsat' END AS verdict FROM (VALUES (1), (2), (3)) a(k), (VALUES (true), (false)) b(r)"),
    "s09_witnesses": (witnesses, _values([("all witnesses hold", "true"), ("integer between 0 and 1", "unsat"), ("rational between 0 and 1", "sat"), ("null compared", "unsat"), ("twice the same", "sat"), ("either side", "sat")], "name, verdict")),
    "a10_solver_effort": (effort, f"""WITH {LINES}, d AS (SELECT a.i AS x, b.i AS y, c.i AS z FROM range(0, 4) a(i), range(0, 4) b(i), range(0, 4) c(i)),
 v AS (SELECT n, q, any_value(w) AS w, bool_or(x >= z + n - 4 AND y = x + n - 3 AND z < y + q - 25 AND (n <= 3 OR x <> z)) AS ok FROM l, d GROUP BY 1, 2)
 SELECT CASE WHEN ok THEN 'sat' ELSE 'unsat' END AS verdict, CAST(sum(w) AS BIGINT) AS systems, CAST(sum(w * CASE WHEN n <= 3 THEN 3 ELSE 4 END) AS BIGINT) AS atoms FROM v GROUP BY 1"""),
}
