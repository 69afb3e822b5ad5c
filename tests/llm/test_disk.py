"""What the near-duplicate join leaves on disk while its result is read."""

import os

from treeseq.llm import common, shingle_join


def test_texts_and_cells_are_gone_when_the_result_is_read(spark, sf):
    root = common.shared_dir(spark).removeprefix("file://")
    stages = lambda: {n for n in os.listdir(root) if n.startswith("stage-")}
    before = stages()
    docs = common.table(spark, sf, "documents")
    out = shingle_join.join(docs)
    left = stages() - before
    columns = [set(spark.read.parquet(f"file://{root}/{n}").columns) for n in left]
    assert columns and not any(c & {"words", "sets", "token", "sketch"} for c in columns), columns
    assert out.count() == docs.count()


def test_rows_without_a_doc_id_are_joined_as_before(spark, sf):
    docs = common.table(spark, sf, "documents").select("doc_id", "text")
    first = docs.orderBy("doc_id").limit(1)
    out = shingle_join.join(docs.unionAll(first.selectExpr("CAST(NULL AS BIGINT) AS doc_id", "text")))
    assert [r.component_id for r in out.where("doc_id IS NULL").collect()] == [first.first().doc_id]
    assert shingle_join.keep_one(docs).count() == shingle_join.join(docs).where("doc_id = component_id").count()
