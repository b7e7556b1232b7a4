"""The queries of the subpackage against DuckDB, and the pipeline against a plain version of it."""

import compare
import pytest
from pyspark.sql import functions as F

import __spark_entry__ as entry
import corpus_pipeline
from kbmatch.llm import decontam, mixing, neardup, quality
from kbmatch.llm.queries import ORACLES, QUERIES
from kbmatch.llm.support import table


@pytest.mark.parametrize("name", sorted(ORACLES))
def test_equals_duckdb(spark, data, name):
    compare.same(spark, data, QUERIES[name], ORACLES[name])


def test_all_ten_are_registered():
    assert sorted(int(n[2:].split("_")[0]) for n in QUERIES) == list(range(1, 11)) and "pipeline" in entry.queries()


def test_pipeline(spark, data):
    """Each stage's decisions, worked out again over plain rows."""
    docs = {r.doc_id: r for r in table(spark, data, "documents").collect()}
    model = quality.train(table(spark, data, "documents"), table(spark, data, "labels"))
    import pyarrow as pa

    good = [i for i, r in docs.items() if model.score(pa.array([r.text]))[0] >= 0.7]
    frame = lambda ids: table(spark, data, "documents").where(F.col("doc_id").isin(ids))
    from test_operators import brute_components

    alone = [i for i, (_, label) in brute_components([(i, docs[i].text) for i in good]).items() if i == label]
    leaked = {r.doc_id for r in decontam.contaminated(frame(alone), table(spark, data, "benchmark")).collect()}
    clean = [i for i in alone if i not in leaked]
    copies = {r.doc_id: r.copies for r in mixing.mix(frame(clean)).collect()}
    rows = corpus_pipeline.run(spark, data).collect()
    got = {}
    for r in rows:
        got[r.doc_id] = got.get(r.doc_id, 0) + 1
    assert got == {i: c for i, c in copies.items() if c}
    assert neardup.near_duplicates(frame(clean)).where("not kept").count() == 0
