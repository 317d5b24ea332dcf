"""Every stage of the corpus pipeline against brute force on its own input, and run() against the stages one by one."""

import importlib.util
import random
from collections import Counter, defaultdict

import pytest

pytestmark = pytest.mark.skipif(importlib.util.find_spec("corpus_pipeline") is None, reason="the pipeline is not here")

COLUMNS = ["doc_id", "text", "lang", "source", "n_chars"]


def _documents():
    r = random.Random(11)
    vocabulary = [f"w{i}" for i in range(2000)]
    text = lambda n: "\n".join(" ".join(r.choice(vocabulary) for _ in range(min(12, n - i))) for i in range(0, n, 12))
    out = []
    for i in range(120):
        t = text(r.randint(20, 300))
        if i % 4 == 0:
            t = "shared header line of this site\n" + t
        out.append([i, t, "en", f"src{i % 3}", len(t)])
    for i in range(120, 150):  # near copies of the first documents
        words = out[i - 119][1].split(" ")
        words[-1] = "changed"
        t = " ".join(words)
        out.append([i, t, "en", f"src{i % 3}", len(t)])
    return [tuple(x) for x in out] + [(150, None, None, None, None), (151, "", "en", "src0", 0), (152, "spam " * 90, "en", "src1", 450)]


@pytest.fixture(scope="module")
def folder(spark, tmp_path_factory):
    d = str(tmp_path_factory.mktemp("corpus"))
    spark.createDataFrame(_documents(), "doc_id long, text string, lang string, source string, n_chars long").repartition(3).write.parquet(f"{d}/documents.parquet")
    spark.createDataFrame([(i, 1, 0) for i in range(0, 100)], "doc_id long, quality int, toxic int").write.parquet(f"{d}/labels.parquet")
    return d


def test_pipeline(spark, folder):
    import corpus_pipeline
    from cubeblocks.llm import line_dedup, packing

    from .test_operators import brute_components, crc, ids_of, words

    docs, seen = spark.read.parquet(f"{folder}/documents.parquet"), {}
    for name, stage in corpus_pipeline.STAGES:
        before = [tuple(r) for r in docs.select(COLUMNS).collect()]
        docs = stage(spark, docs, folder).cache()
        after = docs.collect()
        seen[name] = (before, after)
        if name != corpus_pipeline.STAGES[-1][0]:
            assert docs.columns == COLUMNS

    before, after = seen["quality_rules"]
    fails = {d[0] for d in before if len(words(d[1])) < 50 or d[0] == 152}
    assert {d[0] for d in before} - {r["doc_id"] for r in after} == fails

    before, after = seen["line_dedup"]
    pages = Counter(d[3] for d in before)
    count = Counter((d[3], x) for d in before for x in {y.strip() for y in d[1].split("\n")} if x)
    bad = {k for k, v in count.items() if v >= line_dedup.MIN_PAGES and v > line_dedup.RATIO * pages[k[0]]}
    assert bad
    assert {r["doc_id"]: r["text"] for r in after} == {d[0]: "\n".join(x for x in d[1].split("\n") if (d[3], x.strip()) not in bad) for d in before}

    before, after = seen["ngram_jaccard_join"]
    comp = brute_components(before)
    assert sorted(r["doc_id"] for r in after) == sorted(i for i, (_, c) in comp.items() if c == i)
    assert len(after) < len(before)

    before, after = seen["source_mixing"]
    size = {d[0]: len(words(d[1])) for d in before}
    times = Counter(r["doc_id"] for r in after)
    per = defaultdict(int)
    for d in before:
        per[d[3]] += size[d[0]]
    weight = {s: i % 3 + 1 for i, s in enumerate(sorted(per))}
    for s in per:  # no target reaches its cap here
        target = sum(per.values()) * weight[s] / sum(weight.values())
        assert target < 3 * per[s]
        taken = sum(times[d[0]] * size[d[0]] for d in before if d[3] == s)
        assert abs(taken - target) <= max(size.values()) / 2 + 1

    before, after = seen["best_fit_packing"]
    encode = ids_of(packing.VOCABULARY)
    want = Counter((d[0], crc([*encode(d[1]), 0])) for d in before)
    assert Counter((r["doc_id"], r["ids_crc32"]) for r in after) == want  # no document is over one sequence here
    room = Counter()
    for r in after:
        room[r["sequence_id"]] += r["length"]
    assert max(room.values()) <= 2048 and len(room) <= -(-sum(room.values()) // 2048) + 1

    got = corpus_pipeline.run(spark, folder)
    assert Counter(map(repr, got.drop("sequence_id", "offset").collect())) == Counter(map(repr, docs.drop("sequence_id", "offset").collect()))
