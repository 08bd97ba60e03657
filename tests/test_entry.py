import duckdb
import pytest

import __spark_entry__ as entry

D = "/root/testdata/sf0.001"


@pytest.mark.parametrize("name", ["g1_star_sizes", "g7_inclusion_candidates", "p13_json_fused", "c7_cycle_edges", "s8_data_pagerank", "b5_acyclic_flood", "k4_harvest", "x5_word_similarity", "m3_rdf_shapes"])
def test_same_as_sql(spark, name):
    df = entry.queries()[name](spark, D)
    con = duckdb.connect()
    for t in "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split():
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{D}/{t}.parquet'")
    rel = con.sql(entry.oracle_sql()[name])
    names = list(rel.columns)
    cols = sorted(df.columns)
    assert sorted(names) == cols
    pick = lambda row, names: tuple(str(dict(zip(names, row))[c]) for c in cols)
    assert sorted(pick(tuple(r), df.columns) for r in df.collect()) == sorted(pick(r, names) for r in rel.fetchall())


def test_names():
    assert set(entry.oracle_sql()) <= set(entry.queries())
