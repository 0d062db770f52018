"""Three-phase search for hold-and-wait cycles among transaction templates, coarse to fine.

Statement accesses are a DataFrame (trace, txn, seq, table_name, is_write); the first two phases are joins over it. The
third is decided template by template.
"""

from __future__ import annotations

from collections.abc import Sequence
from typing import NamedTuple

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from lockscope.plans.affine import Affine, Cells
from lockscope.plans.locks import Index, conflict_condition
from lockscope.plans.solve import Or, decide
from lockscope.plans.statements import Statement

ACCESS = "trace string, txn int, seq int, table_name string, is_write boolean"


def transaction_edges(access: DataFrame) -> DataFrame:
    """Pairs of transactions that share a table one of them writes, summed up by table before they meet; mirror pairs once."""
    t = access.groupBy(F.concat_ws(".", "trace", "txn").alias("t"), "table_name").agg(F.bool_or("is_write").alias("w"))
    return t.alias("x").join(t.alias("y"), "table_name").where("x.t <= y.t and (x.w or y.w)").select(F.col("x.t").alias("a"), F.col("y.t").alias("b")).distinct()


def conflict_edges(access: DataFrame, pairs: DataFrame | None = None) -> DataFrame:
    """Statement pairs of two instances on one table, at least one a write: a row for each table; only of the given pairs of transactions."""
    s = access.select(F.concat_ws(".", "trace", "txn").alias("t"), "seq", "table_name", "is_write").groupBy("t", "seq", "table_name").agg(F.bool_or("is_write").alias("is_write"))
    found = s.alias("x").join(s.alias("y"), "table_name").where("x.t <= y.t and (x.is_write or y.is_write)").select(
        F.col("x.t").alias("a"), F.col("y.t").alias("b"), F.col("x.seq").alias("sa"), F.col("y.seq").alias("sb"), "table_name"
    )
    return found if pairs is None else found.join(pairs, ["a", "b"], "left_semi")


def coarse_cycles(edges: DataFrame) -> DataFrame:
    """Two instances, each holding at an earlier statement than it waits at: (a, b, hold_a, wait_a, hold_b, wait_b), mirrors once."""
    edges = edges.select("a", "b", "sa", "sb").distinct()
    x, y = edges.alias("x"), edges.alias("y")
    # a waits for what b holds, b for what a holds
    found = x.join(y, (F.col("x.a") == F.col("y.a")) & (F.col("x.b") == F.col("y.b"))).where("y.sa < x.sa and x.sb < y.sb")
    found = found.select("x.a", "x.b", F.col("y.sa").alias("hold_a"), F.col("x.sa").alias("wait_a"), F.col("x.sb").alias("hold_b"), F.col("y.sb").alias("wait_b"))
    return found.where((F.col("a") < F.col("b")) | (F.struct("hold_a", "wait_a") <= F.struct("hold_b", "wait_b")))


def transaction_cycles(edges: DataFrame, k: int) -> DataFrame:
    """Combinations of k = 2 or 3 transaction instances whose conflicts close a circle, at most two of one trace: each once, in order of name."""
    if k == 2:
        return edges.select(F.concat_ws(">", "a", "b").alias("cycle"))
    e = lambda n: edges.alias(n)
    found = e("x").join(e("y"), F.col("x.b") == F.col("y.a")).join(e("z"), (F.col("z.a") == F.col("x.a")) & (F.col("z.b") == F.col("y.b"))).where("x.a < y.b")
    return found.select(F.concat_ws(">", "x.a", "x.b", "y.b").alias("cycle"))


def rotated(members: Column) -> Column:
    """A circle written down from its least member on, so that its rotations are one."""
    n = F.size(members)
    turns = F.transform(F.sequence(F.lit(0), n - 1), lambda i: F.concat(F.slice(members, i + 1, n), F.slice(members, F.lit(1), i)))
    return F.array_min(turns)


def deadlock_cycles(edges: DataFrame, k: int) -> DataFrame:
    """(members array<struct<t, hold, wait>>): circles of k instances, each of which waits for what the next one holds.

    An instance holds at an earlier statement than it waits at. At most two instances are of one trace. Each circle once.
    """
    e = edges.select("a", "b", "sa", "sb")
    both = e.unionByName(e.select(F.col("b").alias("a"), F.col("a").alias("b"), F.col("sb").alias("sa"), F.col("sa").alias("sb"))).distinct()
    step = both.select(F.col("a").alias("u"), F.col("sa").alias("u_wait"), F.col("b").alias("v"), F.col("sb").alias("v_hold"))
    member = lambda t, hold, wait: F.struct(F.col(t).alias("t"), F.col(hold).alias("hold"), F.col(wait).alias("wait"))
    # a path's first instance has no hold yet, its last no wait
    paths = step.select(F.col("u").alias("t0"), F.col("u_wait").alias("wait0"), F.col("v").alias("last"), F.col("v_hold").alias("hold"), F.array().cast("array<struct<t:string,hold:int,wait:int>>").alias("inner"))
    for _ in range(k - 2):
        paths = paths.join(step, (F.col("last") == F.col("u")) & (F.col("hold") < F.col("u_wait")))
        paths = paths.select("t0", "wait0", F.col("v").alias("last"), F.col("v_hold").alias("hold2"), F.concat("inner", F.array(member("last", "hold", "u_wait"))).alias("inner")).withColumnRenamed("hold2", "hold")
    closed = paths.join(step, (F.col("last") == F.col("u")) & (F.col("hold") < F.col("u_wait")) & (F.col("v") == F.col("t0")) & (F.col("v_hold") < F.col("wait0")))
    members = F.concat(F.array(member("t0", "v_hold", "wait0")), "inner", F.array(member("last", "hold", "u_wait")))
    out = closed.select(members.alias("members"))
    names = F.transform("members", lambda m: m["t"])
    fair = F.forall(names, lambda t: F.size(F.filter(names, lambda x: x == t)) <= 2)
    return out.where(fair).select(rotated(F.col("members")).alias("members")).distinct()


def simplified(access: DataFrame, edges: DataFrame) -> DataFrame:
    """Statements on some conflict edge; the others can't be in a cycle."""
    on = edges.select(F.col("a").alias("t"), F.col("sa").alias("seq")).unionByName(edges.select(F.col("b").alias("t"), F.col("sb").alias("seq"))).distinct()
    return access.withColumn("t", F.concat_ws(".", "trace", "txn")).join(on, ["t", "seq"], "left_semi")


class Trace(NamedTuple):
    """Statements by number; path conditions as (before which statement, atom or affine comparison or container steps).

    results: rows fetched by a statement, each a list of (alias, column, symbol). given: what parameters stand for, as
    (statement, atom): not a condition of the path, but part of the statement.
    """

    statements: dict[int, Statement]
    conditions: tuple[tuple[int, tuple], ...] = ()
    results: dict[int, tuple] = {}
    given: tuple[tuple[int, tuple], ...] = ()


class Member(NamedTuple):
    trace: Trace
    hold: int
    wait: int


def _scoped(item: tuple, scope: str) -> tuple:
    if isinstance(item, Affine):
        return item._replace(terms=tuple((f"{scope}.{v}", c) for v, c in item.terms))
    if isinstance(item, Cells):
        return item._replace(steps=tuple(c if c.fixed else c._replace(key=f"{scope}.{c.key}") for c in item.steps))
    return item._replace(left=f"{scope}.{item.left}", right=None if item.right is None else f"{scope}.{item.right}")


def meets(x: Member, sx: int, y: Member, sy: int, scopes: tuple[str, str], row: str, indexes: Sequence[Index], grain: str, options: dict) -> Or | None:
    """When statement sx of one instance and sy of another conflict, whichever of them writes; None if never."""
    a, b = x.trace.statements[sx], y.trace.statements[sy]
    found = []
    for table in sorted(set(a.aliases.values()) & set(b.aliases.values())):
        for r, w, own, seq, both in ((a, b, x, sx, scopes), (b, a, y, sy, scopes[::-1])):
            if w.target and w.aliases[w.target] == table:
                if grain == "table":
                    return Or(((),))
                found += conflict_condition(r, w, table, indexes, both, row, results=own.trace.results.get(seq), seq=seq, **options)
    return Or(tuple(map(tuple, found))) if found else None


def circle_formula(members: Sequence[Member], indexes: Sequence[Index], use_path: bool = True, grain: str = "lock", **options) -> list | None:
    """And-list that a circle needs, its instances named 1, 2, ...: all conflicts, what parameters stand for, and path
    conditions up to each instance's last statement in it. None if some conflict can't be."""
    out: list = []
    for n, x in enumerate(members):
        m = (n + 1) % len(members)
        edge = meets(x, x.wait, members[m], members[m].hold, (str(n + 1), str(m + 1)), f"r{n}", indexes, grain, options)
        if edge is None:
            return None
        out.append(edge)
    for n, x in enumerate(members, 1):
        out += [_scoped(item, str(n)) for before, item in x.trace.given if before <= x.wait]
        out += [_scoped(item, str(n)) for before, item in x.trace.conditions if use_path and before <= x.wait]
    return out


def formula(cycle: tuple[int, int, int, int], traces: tuple[Trace, Trace], indexes: Sequence[Index], use_path: bool = True, **options) -> list | None:
    """circle_formula of a coarse cycle (hold_a, wait_a, hold_b, wait_b) of two instances."""
    hold_a, wait_a, hold_b, wait_b = cycle
    return circle_formula([Member(traces[0], hold_a, wait_a), Member(traces[1], hold_b, wait_b)], indexes, use_path, **options)


def fine(cycle: tuple[int, int, int, int], traces: tuple[Trace, Trace], indexes: Sequence[Index], use_path: bool = True, **options) -> tuple[str, dict]:
    """Verdict and witness of a coarse cycle (hold_a, wait_a, hold_b, wait_b)."""
    found = formula(cycle, traces, indexes, use_path, **options)
    return ("unsat", {}) if found is None else decide(found)
