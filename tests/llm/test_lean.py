"""Python workers serve every stage of a pipeline; what one stage loads must not weigh on the next."""

import numpy as np
from pyspark.sql import functions as F

from livemono.llm import neardup, packing, tokens

TEXTS = [(i, f"one two three four five six seven {i}") for i in range(8)]


def held(spark, n: int = 16) -> int:
    """How many tokenizers the session's Python workers hold."""

    def run(batches):
        from livemono.llm import tokens

        for b in batches:
            yield b.assign(id=tokens.fast_encoder.cache_info().currsize + tokens.vocabulary.cache_info().currsize)

    return spark.range(n).repartition(n).mapInPandas(run, "id long").agg(F.sum("id")).first()[0]


def test_tokenizers_go_before_other_stages(spark):
    docs = spark.createDataFrame(TEXTS, "doc_id long, text string").repartition(4)
    packing.pack(docs).collect()
    before = held(spark)
    neardup.signatures(docs.repartition(16)).collect()
    assert before > 0 and held(spark) < before


def test_encoders_work_after_they_were_dropped():
    from livemono.llm.common import forget

    ids = tokens.fast_encoder(tokens.tokenizer_path()).text_ids("some words, twice")
    forget()
    assert not tokens.vocabulary.cache_info().currsize and not tokens.fast_encoder.cache_info().currsize
    assert np.array_equal(tokens.fast_encoder(tokens.tokenizer_path()).text_ids("some words, twice"), ids)
