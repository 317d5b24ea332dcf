"""The union of the detectors finds what they find one after the other, in fewer steps."""

import random
import time

from pyspark.sql import functions as F

from cubeblocks.llm import pii

PLAIN = "|".join(f"(?:{p})" for p in pii.DETECTORS.values())
PARTS = [
    "bob", "é", "Ü", "иван", "张伟", "と", "カ", "한", "سلام", "שלום", "ไทย", "𐐀", "😀", "1", "017", "555", "0123", "+49", " ", ".", "-", "_", "+", "(415)", "/", ":", "::", "\n", "@", "@", "@ex.com",
    "x.co", "bob@ab.com", "192.168.1.7", "fe80::1", "AKIA", "ABCDEFGH12345678", "DE89 3704 0044 0532 0130 00", "4111111111111111", "123-45-6789", "415 555 0123", "24be64" * 6, "Mr. ", "M. ", "Frau ",
    "Госпожа ", "Κύριος ", "Smith", "Müller-Schmidt", "Иванова", "A", "f",
]


def all_of(pattern):
    return F.regexp_extract_all("text", F.lit(pattern), F.lit(0))


def test_finds_what_the_detectors_find(spark):
    r = random.Random(3)
    texts = ["".join(r.choices(PARTS, k=r.randint(1, 12))) for _ in range(20_000)]
    docs = spark.createDataFrame([(t,) for t in texts], "text string")
    found = docs.select("text", all_of(PLAIN).alias("want"), all_of(pii.ANY).alias("got"), pii.entities_of(F.col("text")).alias("used")).cache()
    assert found.where("size(want) > 1").count() > 1000
    assert found.where("want <> got OR want <> used").collect() == []


def test_takes_fewer_steps(spark):
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet").select("text").cache()

    def seconds(entities):
        """The better of two runs."""
        spent = []
        for _ in range(2):
            start = time.perf_counter()
            docs.agg(F.sum(F.size(entities))).first()
            spent.append(time.perf_counter() - start)
        return min(spent)

    docs.count()
    assert 2 * seconds(pii.entities_of(F.col("text"))) < seconds(all_of(PLAIN))


def test_long_runs_before_an_at_sign(spark):
    """A run's cost grows with its length, not with the square of it; local parts of any length are found."""
    docs = spark.createDataFrame([(1, "a" * 200_000 + "@ b"), (2, "é" * 200_000 + ".@x.com"), (3, "ab" * 10_000 + "@x.com"), (4, "ก" * 20_000 + "@x.com")], "doc_id long, text string")
    start = time.perf_counter()
    got = {r["doc_id"]: r for r in pii.replace_entities(docs, report=True).collect()}
    assert time.perf_counter() - start < 40
    assert [got[i]["_n_entities"] for i in (1, 2, 3, 4)] == [0, 0, 1, 1]
    assert [len(got[i]["text"].split("@")[0]) for i in (3, 4)] == [20_000, 20_000]
