"""Slices of batches: no row is lost, and what a worker holds beside a batch stays within a bound."""

import tracemalloc

import numpy as np
import pyarrow as pa

from pathsieve.llm import byte_bpe
from pathsieve.llm.batches import slices


def test_slices_keep_all_rows():
    texts = ["a" * 30, None, "", "b" * 500, "c" * 90, "ü" * 20, None]
    whole = pa.RecordBatch.from_arrays([pa.array(range(7)), pa.array(texts, pa.string())], ["i", "t"])
    got = list(slices(iter([whole, whole.slice(0, 0), whole.slice(2, 3)]), 1, 100))
    assert [x for b in got for x in b.column(1).to_pylist()] == [*texts, *texts[2:5]]
    assert all(b.num_rows == 1 or sum(len((x or "").encode()) for x in b.column(1).to_pylist()) <= 600 for b in got) and len(got) > 4
    lists = pa.RecordBatch.from_arrays([pa.array([[1] * n for n in (0, 40, 3, 0, 25)], pa.list_(pa.int64()))], ["s"])
    got = list(slices(iter([lists]), 0, 160))
    assert [len(x) for b in got for x in b.column(0).to_pylist()] == [0, 40, 3, 0, 25] and len(got) > 1


def test_encode_holds_a_slice_of_a_batch():
    ranks = {bytes([i]): i for i in range(256)} | {b"ab": 256, b"abab": 257}
    codec = byte_bpe.Codec(ranks, r"\S+|\s+")
    texts = [None, "", "ab " * 1000, *(f"abab {i % 10} " * 250 for i in range(6000))]
    batch = pa.RecordBatch.from_arrays([pa.array(range(len(texts)), pa.int64()), pa.array(texts, pa.string())], ["doc_id", "text"])
    rows, tokens = 0, 0
    tracemalloc.start()
    for out in byte_bpe.encoded(codec, iter([batch])):
        rows, tokens = rows + out.num_rows, tokens + int(np.sum(out.column(1).to_numpy()))
    most = tracemalloc.get_traced_memory()[1]
    tracemalloc.stop()
    assert rows == len(texts) and tokens == 2000 + 6000 * 250 * 4
    assert most < 12 << 20  # the batch has 10 MB of text, and 24 MB of ids
    first = next(byte_bpe.encoded(codec, iter([batch.slice(0, 2)])))
    assert first.column(2).to_pylist() == [[], []]
    assert next(byte_bpe.encoded(codec, iter([batch.slice(3, 1)]))).column(2).to_pylist() == [[257, 32, 48, 32] * 250]
