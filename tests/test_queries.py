"""Every registered query with an oracle, against DuckDB on the smallest tables."""

import math

import duckdb
import pytest

from density_release.plans import registry

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


def rows(names, found):
    out = []
    for r in found:
        row = []
        for n in names:
            v = r[n]
            row.append("NULL" if v is None or (isinstance(v, float) and math.isnan(v)) else f"{v:.6g}" if isinstance(v, float) else str(v))
        out.append(tuple(row))
    return sorted(out)


@pytest.fixture(scope="module")
def db(sf):
    c = duckdb.connect()
    for t in TABLES:
        c.execute(f"CREATE VIEW {t} AS SELECT * FROM '{sf}/{t}.parquet'")
    return c


@pytest.mark.parametrize("name", sorted(registry.oracle_sql()))
def test_oracle(spark, sf, db, name):
    out = registry.queries()[name](spark, sf)
    want = db.execute(registry.oracle_sql()[name])
    names = [c[0] for c in want.description]
    assert sorted(names) == sorted(out.columns)
    assert rows(names, out.collect()) == rows(names, [dict(zip(names, r)) for r in want.fetchall()])


#: Queries that once made their rows up.
FROM_EVENTS = ["band_sensitivity", "basis_h10", "cell_leverage", "expected_energy", "keyed_noise", "leverage_u5", "map_params", "sigma_grid", "sql_chi2", "sql_cosine_terms", "sql_region_cells"]


@pytest.mark.parametrize("name", FROM_EVENTS)
def test_reads_events(spark, sf, name):
    out = registry.queries()[name](spark, sf)
    assert any("events.parquet" in path for path in out.inputFiles())


def test_entry(spark):
    import __spark_entry__ as entry

    assert entry.entry(spark).count() == 24 * 32 * 32 and set(entry.oracle_sql()) <= set(entry.queries())


def test_nothing_but_llm_imports_llm():
    from pathlib import Path

    root = Path(registry.__file__).parents[1]
    for path in root.rglob("*.py"):
        if "llm" not in path.relative_to(root).parts:
            assert "llm" not in path.read_text(), path
