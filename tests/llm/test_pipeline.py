import duckdb
import pytest

import __spark_entry__ as entry
import corpus_pipeline
from frontier.llm import registry
from frontier.llm.decontam import contamination
from frontier.llm.exact import exact_groups
from frontier.llm.jaccard import jaccard_classes
from frontier.llm.quality import quality_scores
from tests.conftest import SMALL


def test_stages_drop_what_their_operators_decide(spark):
    docs = registry.table(spark, SMALL, "documents")
    ids = lambda df: {r.doc_id for r in df.select("doc_id").collect()}
    decide = [
        lambda d: ids(quality_scores(d, registry.table(spark, SMALL, "labels")).where("predicted = 1")),
        lambda d: ids(exact_groups(d).where("kept")),
        lambda d: ids(jaccard_classes(d).where("component_id = doc_id")),
        lambda d: ids(contamination(d, registry.table(spark, SMALL, "benchmark")).where("not contaminated")),
    ]
    for (name, stage), want in zip(corpus_pipeline.STAGES, decide):
        kept = stage(spark, docs, SMALL)
        assert kept.columns == docs.columns, name
        assert ids(kept) == want(docs), name
        docs = kept
    last = corpus_pipeline.STAGES[-1][1](spark, docs, SMALL)
    assert ids(last) == ids(docs) and last.where("not round_trip").count() == 0
    assert ids(corpus_pipeline.run(spark, SMALL)) == ids(last)


@pytest.mark.parametrize("name", sorted(registry.SQL))
def test_query_equals_sql(spark, name):
    con = duckdb.connect()
    for t in ("documents", "conversations", "benchmark"):
        con.execute(f"create view {t} as select * from '{SMALL}/{t}.parquet'")
    got, want = registry.QUERIES[name](spark, SMALL).toPandas(), con.execute(registry.SQL[name]).df()
    columns = sorted(want.columns)
    assert sorted(got.columns) == columns
    flat = lambda x: sorted(tuple(str(v) for v in r) for r in x[columns].itertuples(index=False))
    assert flat(got) == flat(want)


def test_registry_is_complete():
    names = entry.queries()
    assert all(any(n.startswith(f"op{k}_") for n in names) for k in range(1, 11)) and "pipeline" in names
