"""From collected runs to diagnosis: the statements, conditions and fetched rows of recorders as what the phases read."""

from __future__ import annotations

import re
from collections.abc import Sequence

from pyspark.sql import DataFrame, SparkSession

from lockscope.collect import Recorder
from lockscope.plans import phases, report
from lockscope.plans.locks import Index, parse
from lockscope.plans.statements import Statement

PLACES = "t string, seq int, template string, loc string"


def read_columns(template: str, statement: Statement) -> list[tuple[str, str]] | None:
    """(alias, column) of each fetched value; None if some value is no plain column."""
    listed = re.match(r"\s*select\s+(.*?)\s+from\s", template, re.IGNORECASE | re.DOTALL)
    if statement.kind != "select" or not listed:
        return None
    only = next(iter(statement.aliases)) if len(statement.aliases) == 1 else None
    out = []
    for item in listed[1].split(","):
        alias, _, column = item.strip().rpartition(".")
        if not re.fullmatch(r"\w+", column) or (alias or only) not in statement.aliases:
            return None
        out.append((alias or only, column))
    return out


def as_traces(recorders: Sequence[Recorder]) -> dict[str, phases.Trace]:
    """A Trace for each transaction (trace.txn), its parameters and rows tied to the symbols of the run."""
    out = {}
    for r in recorders:
        cells: dict[tuple[int, int], list[str]] = {}
        for _, seq, row, _, symbol, _ in r.cells:
            cells.setdefault((seq, row), []).append(symbol)
        for txn in sorted({s[1] for s in r.statements}):
            statements, results = {}, {}
            for _, _, seq, template, _, n_rows, _ in (s for s in r.statements if s[1] == txn):
                marks = iter(range(1, template.count("?") + 1))
                read = parse(re.sub(r"\?", lambda _: f":q{seq}.p{next(marks)}", template))
                statements[seq] = read._replace(empty=read.kind == "select" and n_rows == 0)
                columns = read_columns(template, read)
                if columns:
                    results[seq] = tuple(tuple((a, c, x) for (a, c), x in zip(columns, cells[seq, i], strict=True)) for i in range(1, n_rows + 1))
            out[f"{r.trace}.{txn}"] = phases.Trace(statements, tuple(r.path), results, tuple(g for g in r.given if g[0] in statements))
    return out


def diagnose(spark: SparkSession, recorders: Sequence[Recorder], indexes: Sequence[Index], **options) -> dict[str, DataFrame]:
    """report.diagnose over collected runs. Aborted transactions hold locks as well and take part."""
    traces = as_traces(recorders)
    access = [(*t.rsplit(".", 1), seq, table, a == s.target) for t, x in traces.items() for seq, s in x.statements.items() for a, table in s.aliases.items()]
    access = spark.createDataFrame([(t, int(n), seq, table, w) for t, n, seq, table, w in access], phases.ACCESS)
    places = spark.createDataFrame([(f"{r.trace}.{s[1]}", s[2], s[3], f"{r.trace}:{s[2]}") for r in recorders for s in r.statements], PLACES)
    return report.diagnose(access, report.packed(spark, traces), places, indexes, **options)
