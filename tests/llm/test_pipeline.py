import corpus_pipeline
from privmargins.llm import bpe, decontam, linededup, simhash, toxicity
from privmargins.llm.common import read_table

SF = "/root/testdata/sf0.001"


def test_stages_take_effect_one_after_another(spark):
    docs = read_table(spark, SF, "documents")
    labels, items = read_table(spark, SF, "labels"), read_table(spark, SF, "benchmark")
    clean = toxicity.reject(docs, labels)
    lines = linededup.drop_lines(clean)
    kept = simhash.keep_first(lines, 5, 0.8)
    safe = decontam.decontaminate(kept, items)
    want = sorted(map(tuple, bpe.encode_decode(safe, corpus_pipeline._tokenizer_assets.path("word_bpe_49k.json")).collect()))
    got = corpus_pipeline.run(spark, SF)
    assert sorted(map(tuple, got.collect())) == want
    assert docs.count() >= clean.count() == lines.count() > kept.count() >= safe.count() == len(want) > 0


def test_stages_keep_the_columns(spark):
    docs = read_table(spark, SF, "documents").limit(40)
    for name, stage in corpus_pipeline.STAGES[:-1]:
        assert stage(spark, docs, SF).dtypes == docs.dtypes, name
    assert [n for n, _ in corpus_pipeline.STAGES] == ["toxicity", "line_dedup", "simhash_near_dedup", "benchmark_decontamination", "bpe_encoding"]


def test_stages_on_nothing_and_on_nulls(spark):
    schema = "doc_id bigint, text string, lang string, source string, n_chars bigint"
    empty = spark.createDataFrame([], schema)
    nulls = spark.createDataFrame([(None, None, None, None, None), (1, None, None, None, None), (1, "", "en", "s", 0)], schema)
    for name, stage in corpus_pipeline.STAGES:
        assert stage(spark, empty, SF).count() == 0, name
        # only the near-copy stage drops a row of these: doc_id 1 has two, which stay together; a row without a doc_id stays
        assert stage(spark, nulls, SF).count() == 3, name
