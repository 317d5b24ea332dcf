"""Every training pair is an arc, also where it is a small share of the corpus."""

import math
import zlib

import pytest

from cubeblocks.llm import lm_scoring


def test_rare_pairs_are_arcs_in_a_large_corpus(spark):
    held = lambda i: zlib.crc32(str(i).encode()) % 5 == 1
    train = [i for i in range(100) if not held(i)][:43]
    new = next(i for i in range(100) if held(i))
    common = "x " * 30_000
    docs = [(i, common) for i in train[:41]] + [(i, "rare pair") for i in train[41:]] + [(new, "rare pair")]  # 1.2e6 tokens, 2 of them `rare`
    got = {r["doc_id"]: r for r in lm_scoring.score(spark.createDataFrame(docs, "doc_id long, text string").repartition(3)).collect()}
    n = 41 * 30_001 + 2 * 3
    assert n > 1e6 and got[new]["train_tokens"] == n
    uni = lambda c: (c + 0.5) / (n + 0.5 * 5)
    starts = 43
    step = lambda pair, seen, arcs, c: math.log10((pair - 0.75) / seen + 0.75 * arcs / seen * uni(c))
    want = step(2, starts, 2, 2) + step(2, 2, 1, 2) + step(2, 2, 1, starts)
    assert got[new]["score"] == pytest.approx(want, rel=1e-9)
