"""What the classifier's examples take in the driver."""

import random

import numpy as np
import pyarrow as pa

from condchain.llm import common, quality


def test_counts_take_as_few_bytes_as_they_need():
    batch = pa.RecordBatch.from_pydict({"label": pa.array([1, 0, 0], pa.int32()), "text": ["some words here", "again " * 300, "x " * 70_000]})
    made = next(quality._features(1 << 10)([batch]))
    for row, width in enumerate((1, 2, 4)):
        ids, counts = np.frombuffer(made.column(1)[row].as_buffer(), np.int32), made.column(2)[row].as_buffer()
        assert len(counts) == width * len(ids)
        share = quality._shares(ids, memoryview(counts))
        assert share.dtype == np.float32 and abs(share.sum() - 1) < 1e-3 and (share > 0).all()


def test_the_order_of_examples_is_that_of_all_their_bytes():
    rng = random.Random(2)
    examples = []
    for _ in range(200):
        ids = np.array([0] * 20 + [rng.randrange(3) for _ in range(rng.randrange(3))], np.int32) if rng.random() < 0.7 else np.array([rng.randrange(900)], np.int32)
        examples.append((rng.randrange(2), ids, memoryview(bytes(rng.randrange(1, 4) for _ in ids))))
    key = lambda e: (e[0], e[1].tobytes(), quality._shares(e[1], e[2]).tobytes())
    assert [key(e) for e in quality._ordered(examples)] == [key(e) for e in sorted(examples, key=key)]


def test_release_leaves_the_session_at_work(spark):
    common.release(spark)
    assert spark.range(5).count() == 5
