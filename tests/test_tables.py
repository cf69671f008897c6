"""Queries that go over a given table, on small tables of their own."""

import duckdb
import pytest
from nearset.operators import measures, sequence, windows
from nearset.plans import relational, workloads


@pytest.fixture(scope="module")
def folder(spark, tmp_path_factory):
    path = str(tmp_path_factory.mktemp("tables"))
    rows = [(c, t, ("user", "assistant", "system", "user", None)[(c * t + t * t + c) % 5]) for c in range(4) for t in range(3 + 4 * c)]
    spark.createDataFrame(rows, "conv_id long, turn long, role string").coalesce(1).write.parquet(f"{path}/conversations.parquet")
    return path


def both(spark, folder, name):
    duckdb.sql(f"CREATE OR REPLACE VIEW conversations AS SELECT * FROM '{folder}/conversations.parquet/*.parquet'")
    return sorted(map(tuple, workloads.Q[name](spark, folder).collect())), sorted(duckdb.sql(workloads.SQL[name]).fetchall())


@pytest.mark.parametrize("name", ["golden_widths", "golden_examples"])
def test_widths_are_those_of_the_table(spark, folder, name):
    got, want = both(spark, folder, name)
    assert got == want and len(got) > 1


@pytest.mark.parametrize("span", [2, 64])
def test_each_stamp_meets_two_windows_at_most(spark, folder, monkeypatch, span):
    monkeypatch.setattr(relational, "SPAN", span)
    got, want = both(spark, folder, "op_theta_pairs")
    assert got == want and len(got) > 20


def test_worked_examples(spark):
    text, x, widths = workloads.GOLDEN_WIDTHS
    cand = spark.createDataFrame([(list(x),)], "x array<string>")
    found = windows.min_occurrences(sequence.letters(spark, text), cand, len(x)).orderBy("t").collect()
    assert tuple(r.w for r in found) == widths
    for text, x, a, b in workloads.GOLDEN[4:7]:
        cand = spark.createDataFrame([(list(x),)], "x array<string>")
        assert measures.cohesion(sequence.letters(spark, text), cand, len(x)).first()["cohesion"] == pytest.approx(a / b)
