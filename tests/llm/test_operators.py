"""Operators against brute force on small hostile documents, and on empty tables."""

import math
import re
import zlib
from collections import Counter, defaultdict

from cubeblocks import _tokenizer_assets
import pytest
from pyspark.sql import functions as F
from tokenizers import Tokenizer

from cubeblocks.llm import line_dedup, lm_scoring, media_columns, mixing, ngram_join, packing, pii, quality_rules, token_counts, token_store
from cubeblocks.llm.common import table_path

from .fixtures import frame, labels, rows

WORD = re.compile("[^ \t\n\x0b\x0c\r]+")


def words(t):
    return WORD.findall(t or "")


def lower(t):
    return "".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in t)


def bag(rows_):
    return Counter(map(repr, rows_))


# ---- n-gram join ---------------------------------------------------------------------------------------------------


def brute_components(docs):
    sets = {}
    for d in docs:
        w = words(lower(d[1] or ""))
        sets[d[0]] = {tuple(w[i : i + 5]) for i in range(len(w) - 4)} if len(w) >= 5 else {tuple(w)} if w else set()
    ids, parent = sorted(sets), {i: i for i in sets}

    def root(i):
        while parent[i] != i:
            i = parent[i]
        return i

    for i, a in enumerate(ids):
        for b in ids[i + 1 :]:
            both = len(sets[a] & sets[b])
            if sets[a] and sets[b] and 100 * both >= 80 * (len(sets[a]) + len(sets[b]) - both):
                x, y = sorted((root(a), root(b)))
                parent[y] = x
    return {i: (len(sets[i]), root(i)) for i in ids}


def test_join_matches_brute_force(spark):
    want = brute_components(rows())
    got = ngram_join.components(frame(spark)).collect()
    assert len(got) == len(rows())
    assert {r["doc_id"]: (r["n_shingles"], r["component_id"]) for r in got} == want
    assert len({c for _, c in want.values()}) < len(want) - 15


def test_join_on_given_tables(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    want = brute_components([(r["doc_id"], r["text"]) for r in docs.collect()])
    assert {r["doc_id"]: (r["n_shingles"], r["component_id"]) for r in ngram_join.components(docs).collect()} == want


def test_join_second_round_links_across_stars(spark):
    """Hundreds of near copies whose links need both rounds."""
    import random

    r = random.Random(3)
    base = [f"b{i}" for i in range(60)]
    docs = []
    for k in range(150):
        w = list(base)
        for _ in range(r.randint(0, 2)):
            w[r.randrange(60)] = f"x{r.randrange(40)}"
        docs.append((k, " ".join(w)))
    got = ngram_join.components(spark.createDataFrame(docs, "doc_id long, text string")).collect()
    assert {r_["doc_id"]: (r_["n_shingles"], r_["component_id"]) for r_ in got} == brute_components(docs)


def test_keep_one(spark):
    want = brute_components(rows())
    kept = ngram_join.keep_one(frame(spark))
    assert kept.columns == frame(spark).columns
    assert sorted(r["doc_id"] for r in kept.collect()) == sorted(i for i, (_, c) in want.items() if c == i)


# ---- quality rules ---------------------------------------------------------------------------------------------------


def test_quality_counts(spark):
    got = {r["doc_id"]: r["__quality"] for r in quality_rules.judge(frame(spark), labels(spark)).collect()}
    for d in rows():
        t, w, q = d[1] or "", words(d[1]), got[d[0]]
        lines = [x for x in t.split("\n") if words(x)]
        grams = [tuple(w[i : i + 3]) for i in range(len(w) - 2)]
        seen = Counter(grams)
        covered = {j for i, g in enumerate(grams) if seen[g] > 1 for j in range(i, i + 3)}
        assert (q["n_words"], q["word_chars"], q["n_symbols"]) == (len(w), sum(map(len, w)), sum(c in "#*$%&|<>" for c in t))
        assert (q["n_dup_lines"], q["n_repeat_words"]) == (len(lines) - len(set(lines)), len(covered))
        failed = len(w) < 50 or 100 * len(covered) > 50 * len(w)
        assert q["base_failed"] == failed and not (failed and q["kept"])


def test_binomial_tail(spark):
    cases = [(1, 0), (10, 0), (300, 2), (1000, 3), (5000, 30), (40, 1)]
    df = spark.createDataFrame(cases, "n long, k long")
    for r in df.withColumn("p", F.exp(quality_rules.log_binomial_tail(F.col("n"), F.col("k"), 0.01))).collect():
        exact = sum(math.comb(r["n"], i) * 0.01**i * 0.99 ** (r["n"] - i) for i in range(r["k"] + 1))
        assert r["p"] == pytest.approx(exact, rel=1e-9)


def test_certified_cutoffs_bound_false_rejections(spark):
    """Good documents with values spread over [0, 0.1] and bad ones above: a sharp cutoff is certified, and none on tiny holdouts."""
    n = len(quality_rules.LADDERS)
    data = [(i, "en", False, [(i % 100) / 1000.0] + [0.0] * (n - 1)) for i in range(4000)] + [(9000 + i, "xx", False, [0.0] * n) for i in range(20)]
    scored = spark.createDataFrame(data, "_id long, _stratum string, _failed boolean, _v array<double>")
    good = spark.createDataFrame([(d[0], 1) for d in data], "doc_id long, quality int")
    got = {r["_stratum"]: r["_cutoffs"] for r in quality_rules.certified_cutoffs(scored, good).collect()}
    cut = got["en"]["symbol_share"]
    assert cut == 0.1 and "xx" not in got
    assert sum(d[3][0] > cut for d in data if d[1] == "en") / 4000 <= quality_rules.RISK / n


# ---- line dedup --------------------------------------------------------------------------------------------------


def test_line_dedup(spark):
    data = rows()
    host = lambda d: "\0" if d[3] is None else d[3]
    pages = Counter(map(host, data))
    bare = lambda x: x.strip(" \t\n\x0b\x0c\r")
    seen = Counter((host(d), x) for d in data if d[1] is not None for x in {bare(y) for y in d[1].split("\n")} if x)
    bad = {k for k, v in seen.items() if v >= line_dedup.MIN_PAGES and v > line_dedup.RATIO * pages[k[0]]}
    assert bad
    want = [(d[0], d[1] if d[1] is None else "\n".join(x for x in d[1].split("\n") if (host(d), bare(x)) not in bad)) for d in data]
    got = line_dedup.drop_boilerplate(frame(spark))
    assert got.columns == frame(spark).columns
    assert bag((r["doc_id"], r["text"]) for r in got.collect()) == bag(want)


def test_host_of(spark):
    df = spark.createDataFrame([("https://www.Ex.org:80/a?b",), ("http://u@h.example.com#t",), ("nonsense",), (None,)], "u string")
    assert [r[0] for r in df.select(line_dedup.host_of(F.col("u"))).collect()] == ["ex.org", "h.example.com", "", None]


# ---- mixing -----------------------------------------------------------------------------------------------------


def test_mixing(spark):
    data = rows()
    got = mixing.mix(frame(spark), labels(spark))
    assert got.columns == [*frame(spark).columns, "__mix"]
    got = got.collect()
    assert len(got) == len(data)
    size = defaultdict(int)
    for d in data:
        size[d[3]] += len(words(d[1]))
    order = sorted((s for s in size if s is not None)) + [None]
    weight = {s: i % 3 + 1 for i, s in enumerate(order)}
    want, open_, rest = {}, set(order), float(sum(size.values()))
    while True:  # reshare until none is above its cap
        share = {s: rest * weight[s] / sum(weight[x] for x in open_) for s in open_}
        over = {s for s in open_ if share[s] > 3 * size[s]}
        if not over:
            want.update(share)
            break
        for s in over:
            want[s] = 3.0 * size[s]
            rest -= want[s]
        open_ -= over
    taken, most = defaultdict(int), defaultdict(int)
    for r in got:
        m = r["__mix"]
        assert m["size"] == len(words(r["text"])) and m["source_size"] == size[r["source"]]
        assert m["target"] == pytest.approx(want[r["source"]])
        assert m["taken"] <= 3 * m["size"] and (m["size"] == 0 or m["taken"] % m["size"] == 0)
        taken[r["source"]] += m["taken"]
        most[r["source"]] = max(most[r["source"]], m["size"])
    for s in order:
        assert abs(taken[s] - want[s]) <= most[s] / 2 + 1
    again = mixing.mix(frame(spark).repartition(7), labels(spark)).collect()
    assert bag((r["doc_id"], r["__mix"]["taken"]) for r in got) == bag((r["doc_id"], r["__mix"]["taken"]) for r in again)
    assert mixing.mixed(frame(spark), labels(spark)).columns == frame(spark).columns


# ---- tokens -------------------------------------------------------------------------------------------------


def ids_of(vocabulary):
    t = Tokenizer.from_file(_tokenizer_assets.path(vocabulary))
    return lambda text: t.encode(text or "", add_special_tokens=False).ids


def crc(ids):
    return zlib.crc32(b"".join(i.to_bytes(4, "little") for i in ids))


def test_token_counts(spark):
    encode = ids_of(token_counts.VOCABULARY)
    want = []
    for d in rows():
        n = len(encode(d[1]))
        want.append((d[0], len((d[1] or "").encode()), n, n > 2048))
    assert bag(map(tuple, token_counts.count_tokens(frame(spark)).collect())) == bag(want)


def test_token_store(spark):
    encode = ids_of(token_store.VOCABULARY)
    path = token_store.write_store(frame(spark), table_path(spark, "t"))
    start, want = 0, {}
    for d in sorted(rows(), key=lambda d: d[0]):
        ids = [*encode(d[1]), 0]
        want.setdefault(d[0], []).append((start, len(ids), crc(ids), ids))
        start += len(ids)
    got = token_store.read_store(spark, path).collect()
    assert sorted((r["doc"], r["start"], r["n_tokens"], r["ids_crc32"]) for r in got) == sorted((i, *x[:3]) for i, xs in want.items() for x in xs)
    assert {(r["doc"], r["start"]): list(r["ids"]) for r in token_store.read_ids(spark, path).collect()} == {(i, x[0]): x[3] for i, xs in want.items() for x in xs}
    assert spark.read.parquet(f"{path}/manifest").agg(F.sum("n_tokens")).first()[0] == start
    chunks = token_store.chunk_files(spark, path)
    assert chunks.count() == chunks.select("digest").distinct().count()


def test_token_store_detects_damage(spark):
    path = token_store.write_store(frame(spark), table_path(spark, "t"))
    chunks = token_store.chunk_files(spark, path).withColumn("payload", F.expr("overlay(payload placing X'FFFF' from 1)"))
    other = table_path(spark, "t")
    chunks.select(F.col("digest").alias("key"), "payload", F.lit("chunk").alias("kind")).write.partitionBy("kind").parquet(f"{other}/parts")
    spark.read.parquet(f"{path}/recipes").write.parquet(f"{other}/recipes")
    spark.read.parquet(f"{path}/manifest").write.parquet(f"{other}/manifest")
    with pytest.raises(Exception, match="recipe"):
        token_store.read_store(spark, other).collect()


def test_token_store_detects_lost_and_changed_recipes(spark):
    path = token_store.write_store(frame(spark), table_path(spark, "t"))
    recipes = spark.read.parquet(f"{path}/recipes")
    first = recipes.agg(F.min("part")).first()[0]
    for damaged in (recipes.where("pos <> 2"), recipes.where(F.col("part") != first), recipes.withColumn("root", F.when(F.col("pos") == 1, F.lit(b"0" * 16)).otherwise(F.col("root")))):
        other = table_path(spark, "t")
        token_store.chunk_files(spark, path).select(F.col("digest").alias("key"), "payload", F.lit("chunk").alias("kind")).write.partitionBy("kind").parquet(f"{other}/parts")
        damaged.write.parquet(f"{other}/recipes")
        spark.read.parquet(f"{path}/manifest").write.parquet(f"{other}/manifest")
        with pytest.raises(ValueError, match="manifest"):
            token_store.read_store(spark, other)


def test_token_store_refuses_ids_beyond_its_width(spark, monkeypatch):
    docs = spark.createDataFrame([(1, "a b")], "doc_id long, text string")
    with pytest.raises(Exception, match="16 bits"):
        token_store.write_store(docs.where("doc_id = 1"), table_path(spark, "t"), vocabulary=_wide_vocabulary())


def _wide_vocabulary() -> str:
    """A tokenizer file with one id beyond 16 bits."""
    import tempfile

    from tokenizers import models, pre_tokenizers

    t = Tokenizer(models.WordLevel({"a": 1, "b": 70000, "?": 0}, unk_token="?"))
    t.pre_tokenizer = pre_tokenizers.WhitespaceSplit()
    path = tempfile.mkdtemp() + "/t.json"
    t.save(path)
    return path


def test_packing(spark):
    encode = ids_of(packing.VOCABULARY)
    got = packing.pack(frame(spark)).collect()
    by_doc, by_sequence = defaultdict(list), defaultdict(list)
    for r in got:
        by_doc[r["doc_id"]].append(r)
        by_sequence[r["sequence_id"]].append((r["offset"], r["length"]))
    total = 0
    times = Counter(d[0] for d in rows())
    for d in {d[0]: d for d in rows()}.values():
        ids = [*encode(d[1]), 0]
        n = len(ids)
        total += n * times[d[0]]
        ends = list(range(n % 2048 or min(n, 2048), n + 1, 2048))
        pieces = [(p, a, b - a, crc(ids[a:b])) for p, (a, b) in enumerate(zip([0, *ends], ends, strict=False))]
        assert sorted((r["piece"], r["start"], r["length"], r["ids_crc32"]) for r in by_doc[d[0]]) == sorted(pieces * times[d[0]])
    for parts in by_sequence.values():
        at = 0
        for offset, length in sorted(parts):
            assert offset == at
            at += length
        assert at <= 2048
    assert len(by_sequence) <= -(-total // 2048) + 1


def test_plan_uses_histogram_up():
    import numpy as np

    r = np.random.default_rng(5)
    h = np.zeros(2049, np.int64)
    np.add.at(h, np.minimum(2048, r.lognormal(6.3, 0.8, 20000).astype(int) + 1), 1)
    groups, used = packing.plan(h), np.zeros(2049, np.int64)
    for parts, m in groups:
        assert sum(parts) <= 2048
        for p in parts:
            used[p] += m
    assert (used == h).all()
    bound = -(-int((h * np.arange(2049)).sum()) // 2048)
    assert sum(m for _, m in groups) <= 1.01 * bound


# ---- media ------------------------------------------------------------------------------------------------------------


def test_media_round_trip(spark):
    import hashlib

    got = media_columns.carried_digests(media_columns.text_to_avi(frame(spark))).collect()
    want = {d[0]: (d[1] or "").encode() for d in rows()}
    assert len(got) == len(rows())
    for r in got:
        raw = want[r["_id"]]
        payload = raw + b"\xff" * (max(1, -(-len(raw) // 576)) * 576 - len(raw))
        assert (r["n_bytes"], r["payload_bytes"]) == (len(raw), len(payload))
        assert r["payload_sha256"] == hashlib.sha256(payload).hexdigest() and r["tail_crc32"] == zlib.crc32(payload[-32:])
    assert len({(r["payload_sha256"], r["feature"], r["media_sha256"]) for r in got}) == len({r["payload_sha256"] for r in got})


def test_clip_rows(spark):
    media = media_columns.text_to_avi(frame(spark))
    clips = media_columns.clip_rows(media, id_col="_id").collect()
    assert {c["_id"] for c in clips} == {d[0] for d in rows()}
    broken = spark.createDataFrame([(1, bytearray(b"RIFFxxxx")), (2, None), (3, bytearray(b""))], "_id long, media binary")
    assert media_columns.clip_rows(broken, id_col="_id").count() == 0


# ---- LM scoring ---------------------------------------------------------------------------------------------------


def test_lm_scoring(spark):
    data = rows()
    docs = [(d[0], [*words(lower(d[1] or "")), "\n"]) for d in data]
    held = {d[0]: zlib.crc32(str(d[0]).encode()) % 5 == 1 for d in data}
    c = Counter(w for i, ws in docs if not held[i] for w in ws)
    total, v = sum(c.values()), len(c)
    uni = lambda w: (c[w] + 0.5) / (total + 0.5 * (v + 1))
    states = {w for w in c if c[w] >= lm_scoring.STATE_SHARE * total}
    pairs, starts = Counter(), 0
    for i, ws in docs:
        if not held[i]:
            starts += 1
            for a, b in zip([None, *ws], ws, strict=False):
                if (a is None or a in states) and b in states:
                    pairs[a, b] += 1
    pairs = {k: n for k, n in pairs.items() if n >= lm_scoring.ARC_SHARE * total}
    seen = lambda a: starts if a is None else c[a]
    gone = Counter()
    for (a, _), n in pairs.items():
        gone[a] += (n - lm_scoring.DISCOUNT) / seen(a)

    def p(a, b):
        if a is not None and a not in states:
            return uni(b)
        own = (pairs[a, b] - lm_scoring.DISCOUNT) / seen(a) if (a, b) in pairs else 0.0
        return own + (1 - gone[a]) * uni(b)

    want = {}
    for i, ws in docs:
        want[i] = (held[i], len(ws), sum(c[w] > 0 for w in ws), total, sum(math.log10(uni(w)) for w in ws), sum(math.log10(p(a, b)) for a, b in zip([None, *ws], ws, strict=False)))
    got = lm_scoring.score(frame(spark)).collect()
    assert len(got) == len(data)
    for r in got:
        w = want[r["doc_id"]]
        assert tuple(r)[1:5] == w[:4]
        assert r["base_score"] == pytest.approx(w[4], rel=1e-9) and r["score"] == pytest.approx(w[5], rel=1e-9)
    # probabilities after a state sum to 1 over all words and the unknown one
    some = next(iter(states))
    assert sum(p(some, w) for w in c) + (1 - gone[some]) * 0.5 / (total + 0.5 * (v + 1)) == pytest.approx(1.0)


# ---- surrogates --------------------------------------------------------------------------------------------------------

PRIVATE = [
    "Write to Jane.Doe19@mail5.example.com or JANE.DOE19@MAIL5.EXAMPLE.COM, phone +1 (743) 555-3824.",
    "Again +1 743 555 3824 and card 4785380592391139, address 152.143.123.131; ssn 123-45-6789.",
    'token = "24be64439e3e49cf46b2d7c90f3602a3d0b907ff" for Frau Schmidt and Mr. John Smith, Госпожа Иванова.',
    "Clean text with 2024 and 3.14 and Version 2.0. and 1,000 things.",
    None,
    "",
]


def test_surrogates(spark):
    docs = spark.createDataFrame([(i, t, "x") for i, t in enumerate(PRIVATE)], "doc_id long, text string, kind string")
    done = pii.replace_entities(docs, report=True)
    assert done.columns == ["doc_id", "text", "kind", "_n_entities"]
    got = {r["doc_id"]: r for r in done.collect()}
    assert [got[i]["_n_entities"] for i in range(6)] == [3, 4, 4, 0, 0, 0]
    assert [got[i]["text"] for i in (3, 4, 5)] == PRIVATE[3:]
    text = "\n".join(got[i]["text"] for i in range(3))
    for secret in ("Jane", "JANE", "555-3824", "4785380592391139", "152.143", "123-45", "24be64", "Schmidt", "Smith", "Иванова"):
        assert secret not in text
    mails = re.findall(r"[\w.]+@[\w.]+", text)
    assert mails[0].lower() == mails[1].lower() and mails[1].isupper() and re.fullmatch(r"[A-Z][a-z]{3}\.[A-Z][a-z]{2}\d\d@[a-z]{4}\d\.[a-z]{7}\.com", mails[0])
    phones = re.findall(r"\+1[ (\d)-]+\d", text)
    assert len(phones) == 2 and re.sub(r"\D", "", phones[0]) == re.sub(r"\D", "", phones[1])
    assert re.fullmatch(r"\+1 \(\d{3}\) \d{3}-\d{4}", phones[0])
    assert re.search(r"Frau \p{Lu}" if False else r"Frau [A-Z][a-z]+ and Mr\. [A-Z][a-z]+ [A-Z][a-z]+, Госпожа [А-Я][а-я]+\.", text)
    assert [r["text"] for r in pii.replace_entities(docs).orderBy("doc_id").collect()] == [got[i]["text"] for i in range(6)]


def test_surrogates_stay_distinct(spark):
    """Short numbers leave few surrogates, so draws collide and are drawn again."""
    entities = spark.createDataFrame([("ssn", f"1{i:03d}") for i in range(0, 1000, 5)], "kind string, norm string")
    got = pii.surrogate_table(entities).collect()
    assert len(got) == 200 and len({r["core"] for r in got}) == 200
    assert not {r["core"] for r in got} & {r["norm"] for r in got}


# ---- empty tables ---------------------------------------------------------------------------------------------------------


def test_empty_tables(spark):
    docs, marks = frame(spark, []), labels(spark, [])
    assert ngram_join.components(docs).count() == 0
    assert quality_rules.keep_good(docs, marks.limit(0)).count() == 0
    assert line_dedup.drop_boilerplate(docs).count() == 0
    assert mixing.mixed(docs, marks).count() == 0
    assert token_counts.count_tokens(docs).count() == 0
    assert token_store.read_store(spark, token_store.write_store(docs, table_path(spark, "t"))).count() == 0
    assert packing.pack(docs).count() == 0
    assert media_columns.carried_digests(media_columns.text_to_avi(docs)).count() == 0
    assert lm_scoring.score(docs).count() == 0
    assert pii.replace_entities(docs).count() == 0


# ---- joins in blocks, names, long words -----------------------------------------------------------------------------


@pytest.mark.parametrize("few,docs_in_block", [(2, 3), (1, 1), (4, 1024)])
def test_join_in_blocks_matches_brute_force(spark, monkeypatch, few, docs_in_block):
    """Crowded shingles, groups of equal prefix and size whose members differ, chains over several blocks."""
    import random

    monkeypatch.setattr(ngram_join, "FEW", few)
    monkeypatch.setattr(ngram_join, "BLOCK_DOCS", docs_in_block)
    r = random.Random(few)
    base, other = [f"b{i}" for i in range(60)], [f"c{i}" for i in range(90)]
    docs = []
    for k in range(70):
        w = list(base if k % 3 else other)
        for _ in range(r.randint(0, 4)):
            w[r.randrange(len(w))] = f"x{r.randrange(30)}"
        docs.append((k, " ".join(w)))
    tails = [" ".join(f"t{j}_{i}" for i in range(40)) for j in range(6)]
    for k in range(24):  # one rare head, tails that many documents have
        docs.append((100 + k, " ".join(f"head{k // 12}_{i}" for i in range(16)) + " " + tails[k % 6] + (" extra" if k % 5 == 0 else "")))
    docs += [(200 + k, t) for k, t in enumerate(tails * 4)]
    got = ngram_join.components(spark.createDataFrame(docs, "doc_id long, text string")).collect()
    assert {x["doc_id"]: (x["n_shingles"], x["component_id"]) for x in got} == brute_components(docs)


def test_overlaps():
    import numpy as np

    r = np.random.default_rng(1)
    left, right = ([np.unique(r.integers(0, m, n)).astype(np.uint64) for n, m in ((0, 5), (3, 5), (40, 60), (500, 700), (80, 10**6))] for _ in range(2))
    want = [[len(np.intersect1d(a, b)) for b in right] for a in left]
    assert ngram_join.overlaps(left, right).astype(int).tolist() == want


def test_clashing_columns_pass_through(spark):
    docs, marks = frame(spark), labels(spark)
    names = docs.columns
    for out in (mixing.mixed(docs, marks), quality_rules.keep_good(docs, marks), pii.replace_entities(docs), line_dedup.drop_boilerplate(docs), ngram_join.keep_one(docs)):
        assert out.columns == names
        for row in out.collect():
            assert row["_mix"] == "_mix" and row["_quality"] == "_quality" and row["_n_entities"] == "_n_entities" and row["split"] == "split"
    assert pii.replace_entities(docs, report=True).columns == [*names, "__n_entities"]
    assert line_dedup.drop_boilerplate(docs, report=True).columns == [*names, "__n_lines", "__n_dropped"]


def test_long_single_words(spark):
    """A word of a megabyte, alone and among others."""
    long = "é" * 500_000
    docs = spark.createDataFrame([(1, long), (2, f"a {long} b"), (3, "a b"), (4, long)], "doc_id long, text string")
    encode = ids_of(token_counts.VOCABULARY)
    got = {r["doc_id"]: r for r in token_counts.count_tokens(docs).collect()}
    n = len(encode("é" * 1000)) and len(encode(long))
    assert [got[i]["n_tokens"] for i in (1, 2, 3, 4)] == [n, n + 2, 2, n] and got[1]["n_bytes"] == 1_000_000
    joined = {r["doc_id"]: (r["n_shingles"], r["component_id"]) for r in ngram_join.components(docs).collect()}
    assert joined == {1: (1, 1), 2: (1, 2), 3: (1, 3), 4: (1, 1)}


def test_token_counts_ask_once(spark, monkeypatch):
    """Small blocks and ranges: the same counts, and every pre-token is in one range."""
    monkeypatch.setattr(token_counts, "BLOCK_DOCS", 7)
    want = {r["doc_id"]: r["n_tokens"] for r in token_counts.count_tokens(frame(spark)).collect()}
    encode = ids_of(token_counts.VOCABULARY)
    assert want == {d[0]: len(encode(d[1])) for d in rows()}
    words_ = [w for d in rows() for w in (d[1] or "").encode().split()]
    assert len({(w, int(x)) for w, x in zip(words_, token_counts._ranges_of(words_, 64), strict=True)}) == len(set(words_))


def test_mix_with_repeated_rows(spark):
    """Equal rows at the border are taken as often as the budget says, the same in any order."""
    docs = spark.createDataFrame([(7, "a b c d e", "s")] * 9 + [(8, "x y", "s"), (9, "z", "t"), (None, None, None), (None, "q", "t")], "doc_id long, text string, source string")
    got = mixing.mix(docs)
    rows_ = got.collect()
    assert len(rows_) == 13
    for s in ("s", "t"):
        own = [r["_mix"] for r in rows_ if r["source"] == s]
        assert abs(sum(m["taken"] for m in own) - own[0]["target"]) <= max(m["size"] for m in own)
    assert bag(rows_) == bag(mixing.mix(docs.repartition(5)).collect())


def test_piece_encoder_on_hostile_texts():
    import random

    import pyarrow as pa

    from cubeblocks.llm.common import text_chunks
    from cubeblocks.llm.tokens import PieceEncoder

    r = random.Random(11)
    signs = [*"abXY09 '.,-\t\n\r\x0b\x0c\x1c\x85\xa0​　́éß語🙂", "<|endoftext|>", "'ll", " \n ", "  ", " ", "\0"]
    texts = [None if r.random() < 0.02 else "".join(r.choice(signs) for _ in range(r.randint(0, 30))) for _ in range(3000)]
    encoder, encode = PieceEncoder.get("byte_bpe_50k.json"), ids_of("byte_bpe_50k.json")
    for first, data, offsets in text_chunks(pa.array(texts), 3000):
        flat, ends = encoder.ids(data, offsets)
        for d in range(len(offsets) - 1):
            assert flat[ends[d] : ends[d + 1]].tolist() == encode(texts[first + d])
