"""From traces to a report: coarse cycles decided one by one where they lie, located in the source, and merged where they agree."""

from __future__ import annotations

import pickle
from collections.abc import Iterator, Sequence
from itertools import product

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from lockscope.plans import phases
from lockscope.plans import solve as solver
from lockscope.plans.locks import Index

DECIDED = "members array<struct<t:string,hold:int,wait:int>>, verdict string, witness map<string,string>"
TRACES = "t string, body binary"


def packed(spark: SparkSession, traces: dict[str, phases.Trace]) -> DataFrame:
    """Traces as rows (t, body), to join cycles with."""
    return spark.createDataFrame([(t, bytearray(pickle.dumps(x))) for t, x in sorted(traces.items())], TRACES)


def decide(cycles: DataFrame, traces: DataFrame, indexes: Sequence[Index], use_path: bool = True, grain: str = "lock", **options) -> DataFrame:
    """Cycles (members) with verdict and witness.

    Every cycle is joined with the traces of its members, so that a task holds those of its own batch only. Cycles are
    dealt out by all their members: those of one busy pair needn't share a task. All cycles must have equally many.
    """
    k = cycles.select(F.max(F.size("members"))).first()[0] or 0
    rows = cycles.select("members").repartition("members")
    for i in range(k):
        rows = rows.join(traces.select(F.col("t").alias(f"t{i}"), F.col("body").alias(f"body{i}")), F.col("members")[i]["t"] == F.col(f"t{i}"))

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for part in batches:
            found = []
            for r in part.itertuples():
                members = [phases.Member(pickle.loads(getattr(r, f"body{i}")), int(m["hold"]), int(m["wait"])) for i, m in enumerate(r.members)]
                needed = phases.circle_formula(members, indexes, use_path, grain, **options)
                found.append(("unsat", {}) if needed is None else solver.decide(needed))
            yield pd.DataFrame({"members": part["members"], "verdict": [v for v, _ in found], "witness": [{n: str(x) for n, x in sorted(m.items())} for _, m in found]})

    return rows.select("members", *(f"body{i}" for i in range(k))).mapInPandas(run, DECIDED)


def as_pairs(decided: DataFrame) -> DataFrame:
    """Decided circles of two as (a, b, hold_a, wait_a, hold_b, wait_b, verdict, witness)."""
    side = lambda i, s: [F.col("members")[i][c].alias(n) for c, n in (("t", s), ("hold", f"hold_{s}"), ("wait", f"wait_{s}"))]
    return decided.select(*side(0, "a"), *side(1, "b"), "verdict", "witness")


def build(decided: DataFrame, edges: DataFrame, statements: DataFrame) -> DataFrame:
    """A row for each satisfiable cycle: both calls, the tables they may meet on (joined by + where several), where each lock was triggered, and the witness.

    edges: phases.conflict_edges; statements (t, seq, template, loc).
    """
    out = decided.where("verdict = 'sat'")
    tables = edges.groupBy("a", "b", "sa", "sb").agg(F.concat_ws("+", F.array_sort(F.collect_set("table_name"))).alias("tables"))
    for table, sa, sb in (("table_a", "wait_a", "hold_b"), ("table_b", "hold_a", "wait_b")):
        e = tables.select("a", "b", F.col("sa").alias(sa), F.col("sb").alias(sb), F.col("tables").alias(table))
        out = out.join(e, ["a", "b", sa, sb])
    for side in ("a", "b"):
        for role in ("hold", "wait"):
            s = statements.select(F.col("t").alias(side), F.col("seq").alias(f"{role}_{side}"), F.col("template").alias(f"{role}_{side}_sql"), F.col("loc").alias(f"{role}_{side}_loc"))
            out = out.join(s, [side, f"{role}_{side}"], "left")
    return out.withColumn("api_a", F.substring_index("a", ".", 1)).withColumn("api_b", F.substring_index("b", ".", 1))


def group(report: DataFrame) -> DataFrame:
    """Rows that one change would mend: the same calls, tables and places, whichever side is named first."""
    side = lambda s: F.struct(F.col(f"api_{s}").alias("api"), F.col(f"hold_{s}_loc").alias("hold"), F.col(f"wait_{s}_loc").alias("wait"))
    sides = F.sort_array(F.array(side("a"), side("b")))
    keyed = report.select(sides.alias("sides"), F.concat_ws(",", F.array_sort(F.array_distinct(F.array("table_a", "table_b")))).alias("tables"))
    text = lambda i: F.concat(F.col("sides")[i]["api"], F.lit(": "), F.col("sides")[i]["hold"], F.lit(" > "), F.col("sides")[i]["wait"])
    return keyed.groupBy("sides", "tables").agg(F.count("*").alias("n_cycles")).select(text(0).alias("first"), text(1).alias("second"), "tables", "n_cycles")


def diagnose(access: DataFrame, traces: DataFrame, statements: DataFrame, indexes: Sequence[Index], use_path: bool = True, grain: str = "lock", **options) -> dict[str, DataFrame]:
    """Every phase's rows by name: pairs, edges, cycles, kept, decided, report, groups. Each phase reads what the one before left."""
    pairs = phases.transaction_edges(access)
    edges = phases.conflict_edges(access, pairs)
    kept = phases.simplified(access, edges)
    cycles = phases.coarse_cycles(phases.conflict_edges(kept.select(*access.columns), pairs))
    members = lambda: F.array(*(F.struct(F.col(s).alias("t"), F.col(f"hold_{s}").alias("hold"), F.col(f"wait_{s}").alias("wait")) for s in "ab"))
    decided = as_pairs(decide(cycles.select(members().alias("members")), traces, indexes, use_path, grain, **options))
    found = build(decided, edges, statements)
    return {"pairs": pairs, "edges": edges, "kept": kept, "cycles": cycles, "decided": decided, "report": found, "groups": group(found)}


def monolithic(traces: dict[str, phases.Trace], indexes: list[Index], budget: int = 4096) -> tuple[str, int]:
    """The plain way: every choice of two instances and of a hold and a wait in each goes into one disjunction, without phases.

    (verdict, alternatives written out); unknown beyond the budget. Grows with the fourth power of a trace's length.
    """
    options: list[tuple] = []
    names = sorted(traces)
    for i, a in enumerate(names):
        for b in names[i:]:
            x, y = traces[a], traces[b]
            for hold_a, wait_a, hold_b, wait_b in product(x.statements, x.statements, y.statements, y.statements):
                if hold_a < wait_a and hold_b < wait_b:
                    needed = phases.formula((hold_a, wait_a, hold_b, wait_b), (x, y), indexes)
                    if needed is not None:
                        options.append(tuple(needed))
                        if len(options) > budget:
                            return "unknown", len(options)
    return (solver.decide([solver.Or(tuple(options))], budget)[0] if options else "unsat"), len(options)
