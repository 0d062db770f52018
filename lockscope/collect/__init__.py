"""Concolic collection of traces: code runs on concrete values that carry symbols, and leaves statements and path conditions.

A test is a Python callable. Inside `Recorder.recording()` arithmetic and comparisons on symbols are logged; outside, and
in calls marked opaque, values are plain. The driver below wraps any DB-API connection.
"""

from __future__ import annotations

import time
from collections.abc import Callable, Iterator, Sequence
from contextlib import contextmanager
from fractions import Fraction
from typing import Any

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from lockscope.plans.affine import Affine
from lockscope.plans.solve import NEGATED, Atom

CONDITIONS = "trace string, pc_seq int, before_stmt_seq int, origin string, formula string"
STATEMENTS = "trace string, txn int, seq int, template string, params array<string>, n_rows int, outcome string"
CELLS = "trace string, seq int, row_no int, position int, symbol string, value string"
IGNORED = ("driver", "builtin", "container")


class Recorder:
    """Log of one trace. ignore: origins whose branches leave no condition; empty for the uncut run."""

    def __init__(self, trace: str, ignore: Sequence[str] = IGNORED):
        self.trace, self.ignore = trace, tuple(ignore)
        self.on, self.origin = False, ["app"]
        self.conditions: list[tuple] = []
        self.statements: list[list] = []
        self.cells: list[tuple] = []
        self.affine: list[Affine] = []
        self.path: list[tuple[int, Affine | Atom]] = []  # (before which statement, condition)
        self.given: list[tuple[int, Affine | Atom]] = []  # (statement, what a parameter stands for)
        self.fresh = 0

    @contextmanager
    def recording(self) -> Iterator[Recorder]:
        self.on = True
        try:
            yield self
        finally:
            self.on = False

    @contextmanager
    def within(self, origin: str) -> Iterator[None]:
        self.origin.append(origin)
        try:
            yield
        finally:
            self.origin.pop()

    def symbol(self, name: str, value: Any) -> Any:
        """An input or a fetched value; whatever is neither number nor text stays plain."""
        if isinstance(value, str):
            return Text(self, name, value)
        return value if value is None or isinstance(value, (bool, bytes)) else Number(self, {name: Fraction(1)}, Fraction(0), Fraction(value))

    def opaque(self, origin: str, call: Callable, *args: Any) -> Any:
        """Runs a call on concrete values. If a symbol goes in, an unconstrained new one comes out."""
        symbolic = any(isinstance(a, (Number, Text)) for a in args)
        with self.within(origin):
            out = call(*(concrete(a) for a in args)) if origin in self.ignore else call(*args)
        if origin not in self.ignore or not symbolic:
            return out
        self.fresh += 1
        return self.symbol(f"fresh{self.fresh}", concrete(out))

    def branch(self, formula: str, negated: str, taken: bool, atom: Affine | Atom | None = None) -> bool:
        """What held on the way that was taken: the formula, or its negation."""
        if self.on and self.origin[-1] not in self.ignore:
            self.conditions.append((self.trace, len(self.conditions) + 1, len(self.statements) + 1, self.origin[-1], formula if taken else negated))
            if atom is not None:
                held = atom if taken else atom._replace(op=NEGATED[atom.op])
                self.path.append((len(self.statements) + 1, held))
                if isinstance(held, Affine):
                    self.affine.append(held)
        return taken


def concrete(x: Any) -> Any:
    if isinstance(x, Number):
        return int(x.value) if x.value.denominator == 1 else float(x.value)
    return x.value if isinstance(x, Text) else x


class Number:
    """An affine expression over symbols beside its value; products of two symbols drop to a new symbol."""

    __hash__ = None

    def __init__(self, rec: Recorder, terms: dict[str, Fraction], shift: Fraction, value: Fraction):
        self.rec, self.terms, self.shift, self.value = rec, {v: c for v, c in terms.items() if c}, shift, value

    def _of(self, other: Any) -> Number:
        return other if isinstance(other, Number) else Number(self.rec, {}, Fraction(other), Fraction(other))

    def _mix(self, other: Any, sign: int) -> Number:
        o = self._of(other)
        terms = dict(self.terms)
        for v, c in o.terms.items():
            c = c if sign > 0 else -c
            terms[v] = terms[v] + c if v in terms else c
        if sign > 0:
            return Number(self.rec, terms, self.shift + o.shift, self.value + o.value)
        return Number(self.rec, terms, self.shift - o.shift, self.value - o.value)

    def __add__(self, other): return self._mix(other, 1)
    __radd__ = __add__
    def __sub__(self, other): return self._mix(other, -1)
    def __rsub__(self, other): return self._of(other)._mix(self, -1)
    def __neg__(self): return self._of(0)._mix(self, -1)

    def __mul__(self, other):
        o = self._of(other)
        a, b = (self, o) if not o.terms else (o, self)
        if b.terms:
            self.rec.fresh += 1
            return Number(self.rec, {f"fresh{self.rec.fresh}": Fraction(1)}, Fraction(0), self.value * o.value)
        return Number(self.rec, {v: c * b.shift for v, c in a.terms.items()}, a.shift * b.shift, a.value * b.value)

    __rmul__ = __mul__

    def _compare(self, other: Any, op: str) -> bool:
        if not isinstance(other, (Number, int, float, Fraction)):
            return op == "<>"
        d = self._mix(other, -1)
        side = d.value.numerator
        taken = {"=": side == 0, "<>": side != 0, "<": side < 0, "<=": side <= 0, ">": side > 0, ">=": side >= 0}[op]
        if not d.terms:
            return taken
        left = " + ".join(v if c == 1 else f"{c}*{v}" for v, c in sorted(d.terms.items()))
        return self.rec.branch(f"{left} {op} {-d.shift}", f"{left} {NEGATED[op]} {-d.shift}", taken, Affine(tuple(sorted(d.terms.items())), op, -d.shift))

    def __eq__(self, other): return self._compare(other, "=")
    def __ne__(self, other): return self._compare(other, "<>")
    def __lt__(self, other): return self._compare(other, "<")
    def __le__(self, other): return self._compare(other, "<=")
    def __gt__(self, other): return self._compare(other, ">")
    def __ge__(self, other): return self._compare(other, ">=")
    def __bool__(self): return self._compare(0, "<>")


class Text:
    """Text knows equality only."""

    __hash__ = None

    def __init__(self, rec: Recorder, name: str, value: str):
        self.rec, self.name, self.value = rec, name, value

    def __eq__(self, other):
        if not isinstance(other, (Text, str)):
            return False
        right = other.name if isinstance(other, Text) else "'" + other.replace("'", "''") + "'"
        atom = Atom(self.name, "=", other.name if isinstance(other, Text) else None, "" if isinstance(other, Text) else other, "str")
        return self.rec.branch(f"{self.name} = {right}", f"{self.name} <> {right}", self.value == concrete(other), atom)

    def __ne__(self, other): return not self == other


def stands_for(name: str, value: Any) -> Affine | Atom:
    """The parameter equals its value: an expression over symbols, a symbol, or a constant."""
    if isinstance(value, (Text, str)):
        return Atom(name, "=", value.name, "", "str") if isinstance(value, Text) else Atom(name, "=", None, value, "str")
    terms, shift = (value.terms, value.shift) if isinstance(value, Number) else ({}, Fraction(value))
    return Affine(((name, Fraction(1)), *((v, -c) for v, c in sorted(terms.items()))), "=", shift)


class TracedConnection:
    """The four hooks around a DB-API connection: begin or end, prepare, submit, fetch."""

    def __init__(self, rec: Recorder, connection: Any):
        self.rec, self.connection, self.txn = rec, connection, 0

    def begin(self) -> None:
        self.txn += 1

    def _end(self, outcome: str) -> None:
        for s in self.rec.statements:
            if s[1] == self.txn:
                s[6] = outcome

    def commit(self) -> None:
        self.connection.commit()
        self._end("commit")

    def abort(self) -> None:
        self.connection.rollback()
        self._end("abort")

    def submit(self, template: str, *params: Any) -> list[list]:
        """Rows whose values are symbols named by statement, row and column."""
        rows = self.rec.opaque("driver", lambda: self.connection.execute(template, [concrete(p) for p in params]).fetchall())
        if not self.rec.on:
            return [list(r) for r in rows]
        seq = len(self.rec.statements) + 1
        named = [str(concrete(p)) if not isinstance(p, (Number, Text)) else p.name if isinstance(p, Text) else " + ".join([*(v if c == 1 else f"{c}*{v}" for v, c in sorted(p.terms.items())), *([str(p.shift)] if p.shift else [])]) for p in params]
        self.rec.statements.append([self.rec.trace, self.txn, seq, template, named, len(rows), "open"])
        self.rec.given += [(seq, stands_for(f"q{seq}.p{n}", p)) for n, p in enumerate(params, 1) if p is not None]
        out = []
        for i, row in enumerate(rows, 1):
            names = [f"q{seq}.r{i}.c{j}" for j in range(1, len(row) + 1)]
            self.rec.cells += [(self.rec.trace, seq, i, j, n, None if v is None else str(v)) for j, (n, v) in enumerate(zip(names, row, strict=True), 1)]
            out.append([self.rec.symbol(n, v) for n, v in zip(names, row, strict=True)])
        return out


def run_suite(tests: Sequence[tuple[str, Callable[[Recorder, TracedConnection], None]]], connection: Any, ignore: Sequence[str] = IGNORED) -> list[Recorder]:
    """Tests in order on one database, each seeing what those before it left."""
    out = []
    for name, test in tests:
        rec = Recorder(name, ignore)
        with rec.recording():
            test(rec, TracedConnection(rec, connection))
        out.append(rec)
    return out


def frames(spark: SparkSession, traces: Sequence[Recorder]) -> tuple[DataFrame, DataFrame, DataFrame]:
    """Statements, path conditions and fetched cells."""
    rows = lambda name: [tuple(x) for t in traces for x in getattr(t, name)]
    return tuple(spark.createDataFrame(rows(n), s) for n, s in (("statements", STATEMENTS), ("conditions", CONDITIONS), ("cells", CELLS)))


def prune(conditions: DataFrame, ignore: Sequence[str] = IGNORED) -> DataFrame:
    """The relational form of the ignore rule, for logs of uncut runs."""
    return conditions.where(~F.col("origin").isin(*ignore)) if ignore else conditions


def condition_counts(conditions: DataFrame, ignore: Sequence[str] = IGNORED, times: str = "1") -> DataFrame:
    """Path conditions of each trace before and after the ignore rule. times: how many conditions a row stands for."""
    n = F.expr(times).cast("long")
    return conditions.groupBy("trace").agg(F.sum(n).alias("uncut"), F.sum(F.when(~F.col("origin").isin(*ignore), n).otherwise(F.lit(0))).alias("kept"))


def overhead(test: Callable[[Recorder, TracedConnection], None], connect: Callable[[], Any], times: int = 3) -> dict[str, float]:
    """Least seconds of a test: plain (nothing recorded), with the ignore rule, and uncut. Each run gets its own database."""
    out = {}
    for mode, on, ignore in (("plain", False, IGNORED), ("recorded", True, IGNORED), ("uncut", True, ())):
        took = []
        for _ in range(times):
            rec, connection = Recorder(mode, ignore), connect()
            rec.on = on
            began = time.perf_counter()
            test(rec, TracedConnection(rec, connection))
            took.append(time.perf_counter() - began)
        out[mode] = min(took)
    return out
