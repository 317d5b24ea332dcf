"""The surrogates of a kind never run out."""

from pyspark.sql import functions as F

from cubeblocks.llm import pii


def test_surnames_grow_with_the_attempt(spark, monkeypatch):
    monkeypatch.setattr(pii, "SYLLABLES", ["ba"])  # one name of each length
    entities = spark.createDataFrame([("person", f"m name{i}") for i in range(3)], "kind string, norm string")
    drawn = [entities.select(pii.surrogate(F.lit("family"), F.col("norm"), F.lit(n)).alias("c")).first()["c"] for n in (0, 1)]
    assert drawn[0] != drawn[1]  # else the loop below has no end
    cores = [r["core"] for r in pii.surrogate_table(entities).collect()]
    assert len(cores) == len(set(cores)) == 3
