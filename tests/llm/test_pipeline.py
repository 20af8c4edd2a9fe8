"""Each stage against a plain rendering of its decision, and the whole on edge cases."""

from pyspark.sql import functions as F

import corpus_pipeline
from curvemesh.llm import decontaminate, queries, simhash
from tests.llm.test_operators import brute_components, docs  # noqa: F401


def test_stages_keep_columns_and_decide(spark, sf):
    table = queries.table(spark, sf, "documents")
    one = corpus_pipeline.language_id(spark, table, sf)
    assert one.columns == table.columns and one.count() >= 0.99 * table.count()
    two = corpus_pipeline.line_deduplication(spark, one, sf).cache()
    assert two.columns == table.columns
    three = corpus_pipeline.near_duplicates(spark, two, sf).cache()
    fps = {r.doc_id: simhash.fingerprint(r.text) for r in two.collect()}
    label = brute_components(set(fps.values()))
    first = {}
    for d, f in fps.items():
        first[label[f]] = min(d, first.get(label[f], d))
    assert {r.doc_id for r in three.collect()} == set(first.values())
    four = corpus_pipeline.benchmark_decontamination(spark, three, sf)
    items = [decontaminate.normalise(r.text) for r in queries.table(spark, sf, "benchmark").collect()]
    held = {r.doc_id for r in three.collect() if any(i in decontaminate.normalise(r.text) for i in items)}
    assert held.isdisjoint({r.doc_id for r in four.collect()})
    assert corpus_pipeline.byte_bpe(spark, four, sf).count() == four.count()


def test_edges(spark, docs, sf):  # noqa: F811
    frame = docs
    for _, stage in corpus_pipeline.STAGES[:-1]:
        frame = stage(spark, frame, sf)
        assert frame.columns == docs.columns
    out = corpus_pipeline.STAGES[-1][1](spark, frame, sf)
    ids = [r.doc_id for r in out.collect()]
    assert len(ids) == len(set(ids)) and not {0, 1, 2} & set(ids) and 7 in ids
    empty = docs.filter(F.lit(False))
    for _, stage in corpus_pipeline.STAGES:
        empty = stage(spark, empty, sf)
    assert empty.count() == 0


def test_rows_without_an_own_id_are_decided_each_by_itself(spark, sf):
    """Clean distinct texts stay where ids are null or repeated, and go where their own text is the reason."""
    table = queries.table(spark, sf, "documents").filter("doc_id < 120").select("doc_id", "text", "lang", "n_chars")
    item = queries.table(spark, sf, "benchmark").first().text
    lost = F.when(F.col("doc_id") % 3 == 0, F.lit(None)).when(F.col("doc_id") % 3 == 1, F.lit(7)).otherwise(F.col("doc_id"))
    leak = spark.createDataFrame([(1000 + 3 * k + r, f"{item} leak number {k}", "en", 0) for k in range(2) for r in (0, 1)], table.schema)
    for _, stage in corpus_pipeline.STAGES[:-1]:
        rows = table.unionByName(leak) if stage is corpus_pipeline.benchmark_decontamination else table
        plain = stage(spark, rows, sf)
        mixed = stage(spark, rows.withColumn("doc_id", lost.cast("bigint")), sf)
        assert mixed.columns == rows.columns
        if stage is corpus_pipeline.line_deduplication:  # another order of the rows may keep another copy of a line
            lines = lambda df: {x for r in df.collect() for x in r.text.split("\n") if x.strip()}
            a, b = lines(plain), lines(mixed)
            assert len(a ^ b) <= 0.02 * len(a)
        elif stage is corpus_pipeline.near_duplicates:
            assert mixed.count() == plain.count()
        else:
            assert sorted(r.text for r in mixed.collect()) == sorted(r.text for r in plain.collect())
