from contmatch.llm import common, pieces, quality


def test_a_worker_holds_the_tables_of_one_operator(spark):
    """Stages share Python workers: a table goes when another operator's comes, or when a stage without one runs."""
    features = quality.worker_features()
    assert quality.worker_features() is features
    model = pieces.piece_model(pieces.tokenizer_path("piece_bpe_32k.model"))
    assert pieces.piece_model(pieces.tokenizer_path("piece_bpe_32k.model")) is model
    assert list(common._held.values()) == [model]
    common.let_go()
    assert not common._held
    name = "spark.sql.execution.arrow.maxRecordsPerBatch"
    common.small_batches(spark)
    assert int(spark.conf.get(name)) <= common.BATCH
    spark.conf.unset(name)
