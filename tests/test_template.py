"""Worked examples, lock tables, and the solver and index inference against brute force."""

import itertools
import random

import pytest

from lockscope.plans import phases
from lockscope.plans.locks import Index, Predicate, Statement, clash, exclusive_locks, orders, parse, shared_locks, usable, usage_graph
from lockscope.plans.solve import Atom, holds, negate, solve, solve_conjunction
from lockscope.plans.template import FINISH_READ, FINISH_WRITE, INDEXES, finish_trace

OPS = ["=", "<>", "<", "<=", ">", ">="]


def test_worked_examples():
    a = lambda op, c: Atom("a", op, None, c)
    assert solve_conjunction([a("<>", 7), a(">", 3)])[0] == "sat"
    assert solve_conjunction([a("<>", 7), a("=", 7)])[0] == "unsat"
    assert negate(a("=", 7)) == a("<>", 7)


@pytest.mark.parametrize("seed", range(300))
def test_integers_against_enumeration(seed):
    rng = random.Random(seed)
    names = ["x", "y", "z"]
    atoms = [Atom(rng.choice(names), rng.choice(OPS), rng.choice([None, *names]), rng.randint(0, 5)) for _ in range(rng.randint(1, 6))]
    domain = [Atom(n, op, None, c) for n in names for op, c in ((">=", 0), ("<=", 5))]
    verdict, model = solve_conjunction(atoms + domain)
    want = any(all(holds(a, dict(zip(names, v))) for a in atoms) for v in itertools.product(range(6), repeat=3))
    assert verdict == ("sat" if want else "unsat")
    assert verdict == "unsat" or all(holds(a, model) for a in atoms + domain)


def test_reals_between_integers():
    a = [Atom("x", ">", None, 1, "real"), Atom("x", "<", None, 2, "real")]
    verdict, model = solve_conjunction(a)
    assert verdict == "sat" and 1 < model["x"] < 2
    assert solve_conjunction([x._replace(sort="int") for x in a])[0] == "unsat"


def test_strings():
    s = lambda left, op, right, const="": Atom(left, op, right, const, "str")
    assert solve_conjunction([s("a", "=", "b"), s("b", "=", None, "x"), s("a", "<>", None, "x")])[0] == "unsat"
    assert solve_conjunction([s("a", "<>", "b"), s("b", "=", None, "x")])[0] == "sat"


def test_budget_gives_unknown():
    atoms = [Atom(f"v{i}", "<>", f"v{j}", 0) for i in range(8) for j in range(i)] + [Atom(f"v{i}", op, None, c) for i in range(8) for op, c in ((">=", 0), ("<=", 6))]
    assert solve([[atoms]], budget=20)[0] == "unknown"


def test_running_example():
    read = parse(FINISH_READ)
    graph = usage_graph(read, INDEXES)
    assert len(orders(read, graph)) == 2
    assert {(a, i.name) for a, i, _ in usable(read, graph)} == {("i", "ix_order"), ("o", "pk"), ("p", "pk")}
    plain = [i for i in INDEXES if i.name != "ix_size"]
    assert [x[1:4] for x in shared_locks(read, "part", plain)] == [("pk", "row", "S")]
    assert [x[1:4] for x in exclusive_locks(parse(FINISH_WRITE), "part", plain)] == [("pk", "row", "X")]
    t = finish_trace(Atom("stock", ">=", "quantity", 0))
    assert phases.fine((4, 6, 4, 6), (t, t), INDEXES)[0] == "sat"
    bad = finish_trace(Atom("stock", "<", None, 0), Atom("stock", ">=", None, 1))
    assert phases.fine((4, 6, 4, 6), (bad, bad), INDEXES)[0] == "unsat"


@pytest.mark.parametrize("seed", range(200))
def test_usable_edges_against_enumerated_orders(seed):
    rng = random.Random(seed)
    names = ["a", "b", "c", "d"][: rng.randint(1, 4)]
    indexes = [Index(n, f"{n}{c}", "sec", False, (c,)) for n in names for c in "xyz" if rng.random() < 0.7]
    preds = []
    for _ in range(rng.randint(1, 6)):
        value = ("param", "q") if rng.random() < 0.3 else ("column", rng.choice(names), rng.choice("xyz"))
        p = Predicate(rng.choice(names), rng.choice("xyz"), "=", value)
        if value[0] == "param" or value[1] != p.alias:
            preds.append(p)
    s = Statement("select", {n: n for n in names}, tuple(preds))
    graph = usage_graph(s, indexes)
    complete = orders(s, graph)
    if complete:
        used = {(v, i) for u, v, i, _ in graph for o in complete if u == "" or o.index(u) < o.index(v)}
        assert {(a, i) for a, i, _ in usable(s, graph)} == used


def test_lock_cases():
    idx = [Index("t", "pk", "pri", True, ("id",)), Index("t", "ux", "sec", True, ("u",)), Index("t", "ix", "sec", False, ("n",))]
    got = lambda q, **k: [x[1:4] for x in shared_locks(parse(q)._replace(**k), "t", idx)]
    assert got("SELECT * FROM t WHERE id = :a") == [("pk", "row", "S")]
    assert got("SELECT * FROM t WHERE id > :a") == [("pk", "range", "S")]
    assert got("SELECT * FROM t WHERE u = :a") == [("ux", "row", "S"), ("pk", "row", "S")]
    assert got("SELECT * FROM t WHERE n = :a") == [("ix", "range", "S"), ("pk", "row", "S")]
    assert got("SELECT * FROM t WHERE u = :a", empty=True) == [("ux", "range", "S")]
    assert got("SELECT * FROM t WHERE other = :a") == [(None, "table", "S")]
    wrote = lambda q: [x[1:4] for x in exclusive_locks(parse(q), "t", idx)]
    assert wrote("UPDATE t SET n = :a WHERE id = :b") == [("pk", "row", "X"), ("ix", "range", "X")]
    assert wrote("INSERT INTO t (id, u) VALUES (:a, :b)") == [("pk", "row", "X"), ("ux", "row", "X"), ("ix", "range", "X")]
    assert wrote("UPDATE t SET other = 1 WHERE id = :b") == [("pk", "row", "X")]
    table = shared_locks(parse("SELECT * FROM t WHERE other = :a"), "t", idx)[0]
    assert clash(table, exclusive_locks(parse("DELETE FROM t WHERE id = :b"), "t", idx)[0]) and not clash(table, table)
