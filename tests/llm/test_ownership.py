"""Classes of secrets by repositories and owners."""

from __future__ import annotations

from erasegb.llm import secrets


def test_both_counts_decide(spark):
    token = lambda k: f"AbcDef0123456789GhIjKl{k}"
    rows = [(i, f"x {token(1)} y", "one") for i in range(40)] + [(100, f"{token(2)}", "one"), (101, f"{token(2)}", "one")]
    rows += [(200 + i, token(3), f"o{i}") for i in range(3)] + [(300 + i, token(4), f"o{i}") for i in range(2)]
    found = {r.doc_id: (r.n_live, r.n_copied, r.spans) for r in secrets.scan(spark.createDataFrame(rows, "doc_id long, text string, source string")).collect()}
    assert found[0] == (0, 0, "") and found[100] == found[101] == (1, 0, "token:0:23") and found[200] == found[300] == (0, 0, "")
