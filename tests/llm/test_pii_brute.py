"""Surrogates against a plain Python reading of the detectors, on the given documents and on made ones."""

import regex

from cubeblocks.llm import pii

ANY = regex.compile(pii.ANY, regex.V1)
KINDS = {k: regex.compile(p.replace(r"(?<!\p{L})", ""), regex.V1) for k, p in pii.DETECTORS.items()}


def kind_of(entity):
    return next(k for k, p in KINDS.items() if p.fullmatch(entity))


def luhn(digits):
    odd, even = digits[-1::-2], digits[-2::-2]
    return (sum(map(int, odd)) + sum(sum(divmod(2 * int(d), 10)) for d in even)) % 10


def mod97(iban):
    return int("".join(str(int(c, 36)) for c in iban[4:] + iban[:4])) % 97


def bare(kind, entity):
    """The normal form by its definition."""
    if kind in ("phone", "ssn", "card"):
        return "".join(c for c in entity if c in "0123456789")
    if kind == "iban":
        return entity.replace(" ", "")
    if kind == "person":
        woman = regex.match(pii.WOMEN, entity) is not None
        return ("f " if woman else "m ") + regex.sub("^" + pii.TITLES, "", entity).lower()
    return entity.lower()


def shape(text):
    return "".join("9" if c in "0123456789" else "a" if c.isalpha() else c for c in text)


def hold(before, after):
    """What stands between entities is as it was; entities map one to one by normal form, to the same kind and form; none stays."""
    seen, real = {}, {}
    pairs = []
    for old, new in zip(before, after, strict=True):
        if old is None:
            assert new is None
            continue
        found = [m.group() for m in ANY.finditer(old)]
        gaps = ANY.split(old)
        at = 0
        for gap, entity, after_gap in zip(gaps[:-1], found, gaps[1:], strict=True):
            assert new.startswith(gap, at)
            at += len(gap)
            kind = kind_of(entity)
            end = new.index(after_gap, at) if after_gap else len(new)
            m = ANY.match(new, at)
            drawn = m.group() if m else new[at:end]
            pairs.append((kind, entity, drawn))
            at += len(drawn)
        assert new[at:] == gaps[-1], (old, new)
    for kind, entity, drawn in pairs:
        real.setdefault(kind, set()).add(bare(kind, entity))
    for kind, entity, drawn in pairs:
        norm, to = bare(kind, entity), bare(kind, drawn)
        assert kind_of(drawn) == kind, (kind, entity, drawn)
        assert seen.setdefault((kind, norm), to) == to, (entity, drawn)
        assert to not in real[kind]
        if kind in ("phone", "ssn", "card", "iban"):
            assert shape(entity) == shape(drawn)
        if kind == "card" and luhn(norm) == 0:
            assert luhn(to) == 0
        if kind == "iban" and mod97(norm) == 1:
            assert mod97(to) == 1
        assert entity.isupper() == drawn.isupper() or kind in ("secret", "ipv6", "person")
    cores = [(k, v) for (k, _), v in seen.items()]
    assert len(set(cores)) == len(cores)
    domains, families = {}, {}
    for kind, entity, drawn in pairs:
        if kind == "email":
            a, b = (x.lower().split("@")[1] for x in (entity, drawn))
            assert domains.setdefault(a, b) == b
        if kind == "person":
            a, b = (bare(kind, x).split(" ")[-1].split("-") for x in (entity, drawn))
            assert len(a) == len(b)
            for x, y in zip(a, b, strict=True):
                assert families.setdefault(x, y) == y
    for names in (domains, families):
        assert len(set(names.values())) == len(names)
    return pairs


def test_given_documents(spark):
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet").select("doc_id", "text")
    before = {r["doc_id"]: r["text"] for r in docs.collect()}
    got = {r["doc_id"]: r for r in pii.replace_entities(docs, report=True).collect()}
    assert {i: len(ANY.findall(t or "")) for i, t in before.items()} == {i: r["_n_entities"] for i, r in got.items()}
    assert len(hold(list(before.values()), [got[i]["text"] for i in before])) > 50


def test_forms_and_coreference(spark):
    texts = [
        "Frau Müller-Schmidt met Mr. John Smith; later Mr. Smith and MR. SMITH", "Mr. JONES, Mrs. Anna-Maria Jones and Herr Schmidt", "Госпожа Иванова и Господин Пётр Иванов",
        "IBAN DE89 3704 0044 0532 0130 00, GB29NWBK60161331926819, and DE00 3704 0044 0532 0130 00", "Jane.Doe@Ex.com, jane.doe@ex.com, JANE.DOE@EX.COM, bob@ex.com, ann@a.co, eve@b.co",
        "cards 4111 1111 1111 1111 and 4111111111111112", "Иван.Петров@Ex.com", None, "", "nobody",
    ]
    texts += [f"x{i}@h{i % 40}.co, Mr. Name{'abcdefghij'[i % 10]}{'abcdefghij'[i // 10]} Last{'abcdefghij'[i % 10]}" for i in range(100)]
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    got = [r["text"] for r in pii.replace_entities(docs).orderBy("doc_id").collect()]
    pairs = hold(texts, got)
    assert "Müller" not in got[0] and regex.match(r"Frau \p{Lu}\p{Ll}+-\p{Lu}\p{Ll}+ met ", got[0])
    assert any(k == "email" and e == "Jane.Doe@Ex.com" and [c.isupper() for c in d[:8]] == [c.isupper() for c in e[:8]] for k, e, d in pairs)
    jones = next(d for k, e, d in pairs if e == "Mr. JONES")
    assert jones.startswith("Mr. ") and jones[4:].isupper()
