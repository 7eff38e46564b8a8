"""The pipeline's stages, each on what the one before kept."""

import corpus_pipeline
from fragrank.llm import common, line_dedup, near_dup, toxicity
from tests.conftest import SMALL


def test_stages(spark):
    docs = common.table(spark, SMALL, "documents")
    columns = docs.columns
    assert [n for n, _ in corpus_pipeline.STAGES] == ["toxicity", "line_dedup", "near_dedup", "mixing", "encoding"]
    model = toxicity.train(docs, common.table(spark, SMALL, "labels"))
    rejected = {r.doc_id for r in toxicity.score(docs, model).where("rejected").collect()}
    scratch = common.Scratch(spark)
    sizes = [docs.count()]
    for name, stage in corpus_pipeline.STAGES[:-1]:
        before, docs = docs, scratch.keep(stage(spark, docs, SMALL), name)
        assert docs.columns == columns
        sizes.append(docs.count())
        if name == "toxicity":
            assert {r.doc_id for r in before.select("doc_id").collect()} - {r.doc_id for r in docs.select("doc_id").collect()} == rejected
        if name == "line_dedup":
            texts = {r.doc_id: r.text for r in line_dedup.remove_boilerplate(before).collect()}
            assert {r.doc_id: r.text for r in docs.collect()} == texts
        if name == "near_dedup":
            kept = {r.doc_id for r in near_dup.near_duplicates(before, 5).where("kept").collect()}
            assert {r.doc_id for r in docs.collect()} == kept
    assert sizes[0] >= sizes[1] == sizes[2] > sizes[3] > sizes[4] > 0
    encoded = corpus_pipeline.STAGES[-1][1](spark, docs, SMALL).collect()
    assert len(encoded) == sizes[-1] and all(r.lossless for r in encoded)


def test_run_repeats(spark):
    one, two = (sorted((r.doc_id, tuple(r.ids)) for r in corpus_pipeline.run(spark, SMALL).collect()) for _ in range(2))
    assert one == two
