"""The stages, each on what the one before kept, against brute force."""

from __future__ import annotations

import corpus_pipeline
from tests.llm.fixtures import documents, rule_counts
from tests.llm.test_operators import brute_components
from toptree.llm import mixing, quality_rules

SF = "/root/testdata/sf0.001"


def test_stages(spark):
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    names = docs.columns
    steps = dict(corpus_pipeline.STAGES)
    assert len(steps) == 5

    ruled = steps["quality rules"](spark, docs, SF).cache()
    want = set()
    for r in docs.collect():
        c = rule_counts(r["text"], quality_rules.COVER_LIMITS)
        over = any(100 * c[f"cover_{n}"] > p * c["word_chars"] for n, p in quality_rules.COVER_LIMITS.items()) or 100 * c["dup_line_chars"] > quality_rules.LINE_LIMIT * c["word_chars"]
        if c["n_words"] >= 20 and 100 * c["n_repeat_words"] <= 30 * c["n_words"] and not over:
            want.add(r["doc_id"])
    assert {r["doc_id"] for r in ruled.collect()} == want and ruled.columns == names

    good = steps["quality classifier"](spark, ruled, SF).cache()
    labels = {r["doc_id"]: r["quality"] for r in spark.read.parquet(f"{SF}/labels.parquet").collect()}
    before, after = ({r["doc_id"] for r in x.collect()} for x in (ruled, good))
    assert after <= before and not [i for i in before - after if labels.get(i) == 1]

    single = steps["n-gram Jaccard join"](spark, good, SF).cache()
    texts = {r["doc_id"]: r["text"] for r in good.collect()}
    assert {r["doc_id"] for r in single.collect()} == {i for i, (_, c) in brute_components(texts, 5, 80).items() if i == c}

    mixed = steps["mixing sources to target weights"](spark, single, SF).cache()
    planned = {r["doc_id"]: r["taken"] // max(1, r["size"]) for r in mixing.plan(single).collect()}
    assert {r["doc_id"]: r["count"] for r in mixed.groupBy("doc_id").count().collect()} == {k: v for k, v in planned.items() if v}
    assert mixed.columns == names

    packed = steps["packing"](spark, mixed, SF).toPandas()
    total = packed.groupby("doc_id")["length"].sum()
    per_doc = packed.groupby("doc_id")["doc_tokens"].first()
    times = {r["doc_id"]: r["count"] for r in mixed.groupBy("doc_id").count().collect()}
    assert all(total[i] == per_doc[i] * n for i, n in times.items())


def test_run_is_the_stages(spark):
    rows = corpus_pipeline.run(spark, SF)
    assert rows.count() > 0 and "sequence_id" in rows.columns


def test_awkward_rows_through_all_stages(spark, tmp_path):
    """Nulls, empty and very long texts, repeated rows and extra columns, then an empty table."""
    spark.createDataFrame([(i, i % 2, 0) for i in range(8)], "doc_id long, quality int, toxic int").write.parquet(f"{tmp_path}/labels.parquet")
    for docs in (documents(spark, extra=True), documents(spark, [])):
        docs.write.mode("overwrite").parquet(f"{tmp_path}/documents.parquet")
        assert corpus_pipeline.run(spark, str(tmp_path)).columns[0] == "doc_id"
