"""What the kernels of the pipeline's first two stages hold at a time, over a batch of many texts."""

import random
import tracemalloc

import numpy as np
import pyarrow as pa
import pytest

from tilecube.llm import language_id, near_dedup
from tilecube.llm import sketches as S

WORDS = [f"word{i}" for i in range(5000)]


class Kernel:
    """Stands where a DataFrame does and keeps the function that would run in tasks."""

    columns, schema = ["doc_id", "text"], "doc_id long, text string"

    def select(self, *_):
        return self

    def mapInArrow(self, run, _):  # noqa: N802
        return run


@pytest.fixture(scope="module")
def texts():
    rng = random.Random(5)
    # A sign of the upper planes: as a Python string each character takes four bytes.
    return [None, "", *(" ".join(rng.choices(WORDS, k=1000)) + " \U0001f600" for _ in range(800))]


def peak_mb(batches) -> float:
    tracemalloc.start()
    try:
        for x in batches:
            del x
        return tracemalloc.get_traced_memory()[1] / 1e6
    finally:
        tracemalloc.stop()


def batch(texts):
    return pa.record_batch([pa.array(range(len(texts)), pa.int64()), pa.array(texts)], Kernel.columns)


def test_sketches(texts):
    assert peak_mb(near_dedup.sketched(Kernel(), 5)(iter([batch(texts)]))) < 16


def test_groups_of_texts(texts):
    group = [0] * 300 + [1] * (len(texts) - 300)
    t = pa.table({"b": pa.array(group, pa.int64()), "text": pa.array(texts)})
    got = list(near_dedup._groups_of_texts(t, ["b"], 5))
    assert [g[:2] for g in got] == [(0, 300), (300, len(texts))]
    for x, z, sets in got:
        assert all(np.array_equal(a, b) for a, b in zip(sets, S.shingle_sets(texts[x:z], 5), strict=True))
    held = sum(s.nbytes for s in got[1][2]) / 1e6  # a group's sets are needed together
    del got
    assert peak_mb(near_dedup._groups_of_texts(t, ["b"], 5)) < 2 * held + 16


def test_language_id(texts):
    assert peak_mb(language_id.accepted(Kernel(), {"en": b"word1 word2 word3", "de": b"wort und satz"})(iter([batch(texts)]))) < 10
