"""What encoding takes in a Python worker: two of them stand beside the executor's heap."""

import tracemalloc

import numpy as np
import pyarrow as pa

from livemono.llm import bpe, tokens


def test_a_batch_takes_little_memory():
    rng = np.random.default_rng(11)
    texts = [" ".join(map(str, rng.integers(10_000, 30_000, 400))) for _ in range(3500)]
    batch = pa.RecordBatch.from_pydict({"doc_id": pa.array(range(len(texts))), "text": pa.array(texts)})
    encoder = tokens.TextEncoder(tokens.vocabulary(tokens.tokenizer_path()), lambda word: [len(word)], bulk=None)
    tracemalloc.start()
    try:
        for _ in bpe.runs([batch], encoder):
            pass
        peak = tracemalloc.get_traced_memory()[1]
    finally:
        tracemalloc.stop()
    assert peak < 80 << 20, peak
