"""The pipeline's run() against a plain version of its five stages."""

import sentencepiece
from pyspark.sql import functions as F

import corpus_pipeline
from tests.llm.test_operators import components_by_hand
from versiondelta.llm import common, decontamination, quality_classifier, secret_scan


def test_run_against_plain_version(spark, sf):
    docs, labels = spark.read.parquet(f"{sf}/documents.parquet"), spark.read.parquet(f"{sf}/labels.parquet")
    verdict = quality_classifier.decided(docs, labels, *quality_classifier.document_site())
    good = {r.doc_id for r in verdict.filter("kept").collect()}
    rows = [r for r in sorted(docs.collect(), key=lambda r: r.doc_id) if r.doc_id in good]
    first = components_by_hand([r.text for r in rows])
    rows = [r for i, r in enumerate(rows) if first[i][1] == i]
    items = [decontamination.normal(r.text) for r in spark.read.parquet(f"{sf}/benchmark.parquet").collect()]
    rows = [r for r in rows if not any(i in decontamination.normal(r.text) for i in items)]
    left = spark.createDataFrame(rows, docs.schema)
    model = secret_scan.trained(secret_scan.labelled_samples(left, labels))
    spans = {r.doc_id: sorted((x.start, x.end) for x in [*r.base, *r.extra]) for r in secret_scan.scanned(left, model).collect()}

    def blank(r):
        out, at = "", 0
        for a, z in spans[r.doc_id]:
            if a >= at:
                out += r.text[at:a] + "[secret]"
            at = max(at, z)
        return out + r.text[at:]

    sp = sentencepiece.SentencePieceProcessor(model_file=common.PIECE_MODEL)
    want = {r.doc_id: sp.encode(blank(r)) for r in rows}
    got = {r.doc_id: list(r.ids) for r in corpus_pipeline.run(spark, sf).collect()}
    assert got == want and 0 < len(got) < docs.count()


def test_stages_keep_columns_and_empty_tables(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet").limit(0)
    for name, stage in corpus_pipeline.STAGES[:-1]:
        out = stage(spark, docs.withColumn("gone", F.lit(1)), sf)
        assert tuple(out.columns) == corpus_pipeline.COLUMNS and out.count() == 0, name
    assert corpus_pipeline.STAGES[-1][1](spark, docs, sf).count() == 0
