"""Builders of bases, and queries whose rows must come from a given table."""

import datetime

import pytest
from tests.compare import SMALL

from rangefold import basetables as B, registry, surface, workloads
from rangefold.io import load_table


@pytest.mark.parametrize("name", ["base_calendar", "base_cells", "base_values", "q1_three_row_base", *(f"q1_stays_{s}" for s in ("auto", "direct", "merged", "separate", "shared"))])
def test_query_reads_a_given_table(spark, monkeypatch, name):
    found = registry.queries()[name](spark, SMALL)
    if name.startswith("base"):  # the others' intermediates are written before
        assert any(SMALL in f for f in found.inputFiles())

    def none(spark, sf_dir, table, columns=None):
        return load_table(spark, sf_dir, table, columns).where("false")

    monkeypatch.setattr(workloads, "load_table", none)
    monkeypatch.setattr(surface, "load_table", none)
    assert found.count() and not registry.queries()[name](spark, SMALL).count()


def test_three_rows_of_four(spark):
    got = sorted((r.bd, r.bu) for r in registry.queries()["q1_three_row_base"](spark, SMALL).collect())
    assert got == [(datetime.date(2024, 1, 15), 3), (datetime.date(2024, 1, 16), 2), (datetime.date(2024, 1, 16), 3)]


def test_bases_over_a_column(spark):
    df = spark.createDataFrame([(2, "2024-02-28"), (None, "2024-03-01"), (5, None), (2, "2024-02-29")], "c int, t string")
    assert [r.cell for r in B.occupied_cells_base(df, "c").collect()] == [r.cell for r in B.cells_base(spark, 6).collect()] == list(range(6))
    assert B.occupied_cells_base(df.selectExpr("-c AS c"), "c").count() == 0
    assert B.spanned_calendar_base(df, "t").collect() == B.calendar_base(spark, "2024-02-28", "2024-03-01").collect()
    assert [tuple(r) for r in B.present_values_base(df, "c", [(2, "a"), (3, "b"), (None, "n")], "k int, x string").collect()] == [(2, "a")]
