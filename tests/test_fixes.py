"""Fixes as rewrites: each case can close a circle without its fix, and which ones can't with it."""

from lockscope.plans import fixes


def test_fixes_rule_their_cases_out(spark):
    rows = {r["case"]: r for r in fixes.verdicts(spark).collect()}
    assert len(rows) == 18 and all(r["before"] for r in rows.values())
    # writes first, then a scan: a range that takes in its neighbour may still meet the other side's new row
    assert {d for d, r in rows.items() if r["after"]} == {"d5", "d6", "d10"}


def test_rewrites():
    apart = fixes.reads_apart(fixes.PATTERNS["new item"]).transactions
    assert [[s[0] for s in t] for t in apart] == [["scan"], ["insert"]]
    assert [[s[0] for s in t] for t in fixes.unused_read_dropped(fixes.PATTERNS["lookup"]).transactions] == [["insert"]]
    assert [[s[0] for s in t] for t in fixes.writes_first(fixes.PATTERNS["address"]).transactions] == [["insert", "scan"]]
    (upsert,), = fixes.merged_to_upsert(fixes.PATTERNS["lock row"]).transactions
    assert fixes.parse(upsert[2]).kind == "upsert"
    # rewriting again changes nothing
    for fix, rewrite in fixes.FIXES.items():
        if fix != "f2":
            once = rewrite(fixes.PATTERNS[next(c[4] for c in fixes.CASES if c[5] == fix)])
            assert rewrite(once) == once


def test_verdicts_by_line(spark):
    """Every order line is a case's pair of keys; point accesses close a circle on one key only."""
    folder = "/root/testdata/sf0.001"
    df = fixes.TABLE["f_all_rewrites"][0](spark, folder)
    assert any(f.endswith("lineitem.parquet") for f in df.inputFiles())
    rows = df.collect()
    n_lines = spark.read.parquet(f"{folder}/lineitem.parquet").count()
    met = {d: sum(r["n_lines"] for r in rows if r["case"] == d and r["before"]) for d, *_ in fixes.CASES}
    assert all(sum(r["n_lines"] for r in rows if r["case"] == d) == n_lines for d in met)
    assert met["d1"] == n_lines and 0 < met["d14"] == met["d17"] < n_lines
    assert {r["case"] for r in rows if r["after"]} == {"d5", "d6", "d10"}
