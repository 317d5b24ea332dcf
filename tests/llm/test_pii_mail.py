"""Mail addresses in scripts without case."""

import re

from cubeblocks.llm import pii


def test_mail_of_any_script(spark):
    texts = ["见张伟@ab.com", "と书张伟@ab.com", "写信bob@ab.com", "请bob@ab.com", "שלום@ab.com", "سلام@ab.com", "иван@ab.com"]
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    got = [r["text"] for r in pii.replace_entities(docs).orderBy("doc_id").collect()]
    assert got[2].startswith("写信") and got[2][2:] == got[3][1:] != "bob@ab.com"
    for text, new, script in zip(texts, got, ("[一-鿿]", "[一-鿿]", "", "", "[א-ת]", "[ء-ي]", "[а-я]"), strict=True):
        assert text != new
        if script:
            assert re.fullmatch(f"と?{script}+@[a-z]{{2}}\\.com", new)
            assert new.split("@")[0].lstrip("と") != text.split("@")[0].lstrip("と")


def test_hosts_that_clash_are_drawn_again(spark):
    columns = [pii.F.lit("domain"), pii.F.lit("a.co")]
    hosts = {spark.range(1).select(pii.surrogate(*columns, pii.F.lit(n)).alias("c")).first()["c"] for n in range(8, 14)}
    assert len(hosts) > 1
