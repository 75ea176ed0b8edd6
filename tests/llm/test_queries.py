import os

import duckdb
import pytest

import corpus_pipeline
from netseg.llm import registry


def norm(v):
    return round(v, 7) + 0.0 if isinstance(v, float) else v if isinstance(v, (int, bool, str, type(None))) else str(v)


@pytest.mark.parametrize("name", list(registry.ORACLES))
def test_query_equals_its_sql(spark, sf_dir, name):
    con = duckdb.connect()
    for f in os.listdir(sf_dir):
        con.execute(f"CREATE VIEW {f[:-8]} AS SELECT * FROM '{sf_dir}/{f}'")
    df = registry.QUERIES[name](spark, sf_dir)
    rel = con.sql(registry.ORACLES[name])
    columns = sorted(df.columns)
    assert columns == sorted(rel.columns)
    names = rel.columns
    ours = sorted(repr([norm(r[c]) for c in columns]) for r in df.collect())
    assert ours == sorted(repr([norm(r[names.index(c)]) for c in columns]) for r in rel.fetchall())


def test_pipeline(spark, sf_dir):
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    kept = docs
    for name, stage in corpus_pipeline.STAGES[:-1]:
        out = stage(spark, kept, sf_dir)
        assert out.columns == docs.columns
        ids = [r.doc_id for r in out.select("doc_id").collect()]
        assert 0 < len(ids) == len(set(ids)) <= kept.count(), name
        kept = spark.createDataFrame(out.collect(), docs.schema)
    assert corpus_pipeline.STAGES[-1][1](spark, kept, sf_dir).count() == kept.count()
    assert corpus_pipeline.run(spark, sf_dir).count() == kept.count()
