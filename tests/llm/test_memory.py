"""Workers hand memory back after large blocks, and find the same links."""

import numpy as np
import pyarrow as pa
from logshred.llm import ngram_join, text


def _batch(n):
    blobs = []
    for i in range(n):
        g = np.arange(i % 2, 40 + i % 2, dtype=np.uint64)
        blobs.append([g.tobytes() + ngram_join.planes(np.full(40, 2))])
    whole = {"label": [0] * n, "i": [0] * n, "j": [0] * n, "side": [0] * n, "id": range(n), "n": [40] * n, "most": [99] * n, "component": range(n)}
    return pa.RecordBatch.from_pydict({k: pa.array(list(v), pa.int64()) for k, v in whole.items()} | {"g": pa.array(blobs, pa.list_(pa.binary()))})


def test_large_blocks_hand_memory_back(monkeypatch):
    calls = []
    monkeypatch.setattr(text, "_libc", lambda: calls.append(1))
    key, batch = (pa.scalar(0),) * 3, _batch(12)
    small = list(ngram_join._block_links(80)(key, iter([batch])))
    assert not calls
    monkeypatch.setattr(ngram_join, "_LARGE_BLOCK", 0)
    large = list(ngram_join._block_links(80)(key, iter([batch])))
    assert len(calls) == 2 and large == small and large[0].num_rows == 66
