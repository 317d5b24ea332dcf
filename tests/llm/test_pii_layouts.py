"""Each layout of an entity is found as a whole and by its kind."""

from cubeblocks.llm import pii

LAYOUTS = {
    "phone": ["+14155550123", "415 555 0123", "1-415-555-0123", "+49 30 1234567", "+33 1 23 45 67 89", "030 1234567", "01 23 45 67 89", "+1 (017) 555-7713", "+49 (0) 30 1234567", "(030) 1234567"],
    "ipv6": ["2001:db8:0:0:0:0:2:1", "2001:db8::2:1", "fe80::1", "::1"],
    "card": ["3782 822463 10005", "3782-822463-10005", "4785 3805 9239 1139", "0123 4567 8901 2345"],
    "ssn": ["123-45-6789", "012-45-6789"],
    "person": ["Dr. Weber", "Prof. Dr. Anna Weber", "Sra. García", "Sr. García", "M. Dupont", "Mme Dupont", "Mr. John Smith"],
}
CLEAN = ["01.02.2024", "05/06/2024", "2024-01-02", "std::vector", "1,000 and 3.14", "version 2.0.1", "at 12:30:45"]


def test_layouts(spark):
    given = [(k, e) for k, es in LAYOUTS.items() for e in es] + [("", e) for e in CLEAN]
    docs = spark.createDataFrame([(i, f"so {e}, then") for i, (_, e) in enumerate(given)], "doc_id long, text string")
    got = {r["doc_id"]: r for r in pii.replace_entities(docs, report=True).collect()}
    bad = [(given[i], r["_n_entities"], r["text"]) for i, r in got.items() if (r["_n_entities"] != (given[i][0] != "")) or ((given[i][1] in r["text"]) == (given[i][0] != ""))]
    assert not bad, bad
    kinds = spark.createDataFrame([x for x in given if x[0]], "kind string, e string").select("kind", "e", pii.kind_of(pii.F.col("e")).alias("got")).where("kind <> got").collect()
    assert not kinds, kinds
