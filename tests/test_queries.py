"""Every query with an SQL twin against DuckDB on the smallest tables; the others give rows."""

import pytest

from repsample import catalog

SLOW = {n for n in catalog.queries() if n.startswith("exp_")}


def rows(pdf):
    pdf = pdf[sorted(pdf.columns)]
    cell = lambda v: "NULL" if v is None or (v != v) is True or str(v) in ("<NA>", "NaT") else f"{v:.9g}" if isinstance(v, float) else str(v)
    return sorted(tuple("NULL" if str(v) == "<NA>" else cell(v) for v in r) for r in pdf.astype(object).itertuples(index=False))


@pytest.mark.parametrize("name", sorted(catalog.oracle_sql()))
def test_equals_sql(spark, duck, tiny, name):
    found, wanted = catalog.queries()[name](spark, tiny).toPandas(), duck.execute(catalog.oracle_sql()[name]).df()
    assert sorted(found.columns) == sorted(wanted.columns)
    number = lambda df: df.apply(lambda c: c.astype("float64") if c.dtype.kind in "fi" and c.isna().any() else c)
    assert rows(number(found)) == rows(number(wanted))


@pytest.mark.parametrize("name", sorted(set(catalog.queries()) - set(catalog.oracle_sql()) - SLOW))
def test_gives_rows(spark, tiny, name):
    assert catalog.queries()[name](spark, tiny).count() > 0


def test_names_agree():
    assert set(catalog.oracle_sql()) <= set(catalog.queries())
