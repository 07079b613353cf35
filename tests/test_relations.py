import duckdb
import pytest
from pyspark.errors import AnalysisException

from quartets import registry
from quartets.plans import published

TABLES = "region nation customer supplier part orders lineitem events embeddings".split()
NAMES = ["speedup_table", "crossover_cores", "purify_share", "basis_census", "join_asof", "win_islands", "agg_cube", "stream_tumbling", "stream_sliding"]


@pytest.mark.parametrize("name", NAMES)
def test_equals_sql(spark, sf_dir, name):
    con = duckdb.connect()
    for t in TABLES:
        con.sql(f"CREATE VIEW {t} AS SELECT * FROM '{sf_dir}/{t}.parquet'")
    out = registry.queries()[name](spark, sf_dir)
    names = ", ".join(sorted(out.columns))
    want = con.sql(f"SELECT {names} FROM ({registry.oracle_sql()[name]})").fetchall()
    assert sorted(str(tuple(r)) for r in out.select(*sorted(out.columns)).collect()) == sorted(map(str, want))


MOVED: list[str] = ["agg_pivot", "balance_table", "basis_census", "block_matmul", "block_owner", "blocks_roundtrip", "boys_f0", "calls_table", "congruence", "coo_matmul", "crossover_cores", "density_delta"]


@pytest.mark.parametrize("name", MOVED)
def test_reads_a_given_table(spark, sf_dir, name):
    con = duckdb.connect()
    for t in TABLES:
        con.sql(f"CREATE VIEW {t} AS SELECT * FROM '{sf_dir}/{t}.parquet'")
    out = registry.queries()[name](spark, sf_dir)
    names = sorted(out.columns, key=str.lower)
    want = con.sql(f"SELECT {', '.join(names)} FROM ({registry.oracle_sql()[name]})").fetchall()
    assert want and sorted(str(tuple(r)) for r in out.select(*names).collect()) == sorted(map(str, want))
    with pytest.raises(AnalysisException):
        registry.queries()[name](spark, "/nowhere").collect()


def test_published_claims(spark, sf_dir):
    q = registry.queries()
    assert {r.molecule: r.cores for r in published.crossover(published.times(spark), "new", "queue").collect()} == {"P120": 768, "P180": 108, "L302": 1728, "L434": 3072}
    assert {(r.molecule, r.shells, r.functions) for r in published.census(published.formula_atoms(spark)).collect()} == {("P120", 648, 1464), ("P180", 990, 2250), ("L302", 1206, 2410), ("L434", 1734, 3466), ("P36", 180, 396), ("L32", 126, 250)}
    assert [r.pct for r in q["purify_share"](spark, sf_dir).orderBy("cores").collect()] == [1.09, 2.47, 3.46, 6.39, 9.92, 14.3, 14.39]
