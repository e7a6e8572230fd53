"""The pipeline's stages on the smallest tables."""

import corpus_pipeline
from tests.conftest import SMALL
from walkcluster.llm import exact_dedup, near_dedup
from walkcluster.llm._base import written


def test_stages_keep_their_promises(spark):
    docs = spark.read.parquet(f"{SMALL}/documents.parquet")
    cols = docs.columns
    n = docs.count()
    for name, stage in corpus_pipeline.STAGES[:-1]:
        docs = written(stage(spark, docs, SMALL), name)
        assert docs.columns == cols and docs.count() <= n
        n = docs.count()
    assert exact_dedup.exact_groups(docs).where("NOT kept").count() == 0
    assert near_dedup.near_groups(docs).where("NOT kept").count() == 0
    packed = corpus_pipeline.STAGES[-1][1](spark, docs, SMALL)
    assert packed.select("doc_id").distinct().count() == n
    assert packed.groupBy("sequence_id").sum("length").where("`sum(length)` > 2048").count() == 0


def test_run_on_hard_rows(spark, tmp_path):
    """Null texts and ids, copies, an empty table and columns with clashing names."""
    rows = [(1, "one two three four five six"), (2, "one two three four five six"), (3, None), (4, ""), (None, "some other words"), (5, "a b c d e f g h"), (6, "a b c d e f g h i"), (6, "a b c d e f g h i")]
    docs = spark.createDataFrame([(i, t, None, "s", None, "x", 1) for i, t in rows], "doc_id long, text string, lang string, source string, n_chars long, salt string, `a.b` int")
    for folder, df in (("some", docs), ("none", docs.limit(0))):
        df.write.parquet(f"{tmp_path}/{folder}/documents.parquet")
        spark.createDataFrame([(1, 0, 0), (2, 1, None), (None, 0, 1)], "doc_id long, quality int, toxic int").write.parquet(f"{tmp_path}/{folder}/labels.parquet")
    got = corpus_pipeline.run(spark, f"{tmp_path}/some").collect()
    assert sorted(str(r.doc_id) for r in got) == ["2", "4", "5", "None"]
    assert corpus_pipeline.run(spark, f"{tmp_path}/none").count() == 0
