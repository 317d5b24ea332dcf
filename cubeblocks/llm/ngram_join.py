"""N-gram Jaccard self-join by grouped prefixes.

A document is the set of its five-word shingles (64-bit hashes). Equal sets collapse into one class first. All shingles stand in one fixed order, rare
ones first: by a count sketch of bounded size over the whole corpus, then by hash. Two sets with Jaccard similarity t share a shingle among
their first n - ceil(t n) + 1. Classes with the same prefix and size form a group; only groups are posted by prefix shingle.

Neither round emits all pairs of a near-copy group. First every shared prefix shingle ties its groups to the smallest one (a star), and every group
its members; the ties that hold when verified give components. Then the group pairs left to decide are those across components, found in two ways. A
shingle of few groups emits their pairs; those that share enough shingles of their prefixes are expanded to members and verified. A shingle of
many groups emits none: their members are packed into blocks by the most common such shingle and by size, blocks that share a shingle meet as
wholes, and a worker counts the shared shingles of all their pairs, verifies those that share enough and returns one link for each two components
that meet. Every pair of sets that shares a prefix shingle, fits in size and isn't joined already is decided, so the components are those of the exact join.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import documents, hash_words, materialise, mix64, release, shielded, text_chunks
from .components import connected

WORDS = 5
PERCENT = 80
#: Cells of the count sketch (2^SKETCH_BITS, 4 MB of ranks on each worker) and of the filter in front of text reads.
SKETCH_BITS = 22
FILTER_BITS = 28
_CHUNK = 1 << 16
#: Most groups of a shingle whose pairs are emitted as rows; beyond it blocks meet.
FEW = 32
#: Parts of a star's pairs.
SALTS = 64
#: Bytes and documents of a block, about.
BLOCK_BYTES, BLOCK_DOCS = 1 << 20, 1024
_ODD = np.array([0x9E3779B97F4A7C15, 0xC2B2AE3D27D4EB4F, 0x165667B19E3779F9, 0xD6E8FEB86659FD93, 0xA0761D6478BD642F], np.uint64)


def shingle_sets(column):
    """(row, sorted distinct shingle hashes) for every row of an Arrow text column."""
    for first, data, offsets in text_chunks(column):
        words, ends = hash_words(data, offsets)
        n = len(words) - WORDS + 1
        windows = mix64(sum(words[k : k + n] * _ODD[k] for k in range(WORDS))) if n > 0 else np.zeros(0, np.uint64)
        for d in range(len(ends) - 1):
            a, b = int(ends[d]), int(ends[d + 1])
            if b - a >= WORDS:
                yield first + d, np.unique(windows[a : b - WORDS + 1])
            elif b > a:  # a short text is one shingle of its own kind
                yield first + d, mix64(np.array([(words[a:b] * _ODD[: b - a]).sum() + np.uint64(b - a)], np.uint64))
            else:
                yield first + d, np.zeros(0, np.uint64)


def _slim(docs: DataFrame, id_col: str, text_col: str) -> DataFrame:
    return docs.select(F.col(id_col).cast("long").alias("id"), F.col(text_col).alias("text"))


def count_sketch(texts: DataFrame) -> np.ndarray:
    """Rank (uint8, logarithmic) of each cell by the number of sets with a shingle in it. Counts are added up in chunks; 2^SKETCH_BITS numbers arrive here."""
    cells = 1 << SKETCH_BITS

    def count(batches):
        total = np.zeros(cells, np.uint32)
        for batch in batches:
            held, size = [], 0
            for _, s in shingle_sets(batch.column(0)):
                held.append(s >> np.uint64(64 - SKETCH_BITS))
                size += len(s)
                if size > 2_000_000:
                    total += np.bincount(np.concatenate(held).astype(np.int64), minlength=cells).astype(np.uint32)
                    held, size = [], 0
            if held:
                total += np.bincount(np.concatenate(held).astype(np.int64), minlength=cells).astype(np.uint32)
        if total.any():
            for i in range(0, cells, _CHUNK):
                part = total[i : i + _CHUNK]
                width = 1 if part.max() < 256 else 4
                yield pa.RecordBatch.from_arrays([pa.array([i // _CHUNK], pa.int32()), pa.array([part.astype(f"<u{width}").tobytes()], pa.binary())], names=["chunk", "counts"])

    def add(batches):
        totals: dict[int, np.ndarray] = {}
        for batch in batches:
            for chunk, counts in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                part = np.frombuffer(counts, "<u1" if len(counts) == _CHUNK else "<u4").astype(np.uint64)
                totals[chunk] = totals[chunk] + part if chunk in totals else part
        for chunk, total in totals.items():
            rank = np.minimum(255, np.rint(12 * np.log2(total + 1.0))).astype(np.uint8)
            yield pa.RecordBatch.from_arrays([pa.array([chunk], pa.int32()), pa.array([rank.tobytes()], pa.binary())], names=["chunk", "counts"])

    made = texts.select("text").mapInArrow(count, "chunk int, counts binary")
    rows = made.repartition(cells // _CHUNK, "chunk").mapInArrow(add, "chunk int, counts binary").collect()  # cells / _CHUNK rows
    ranks = np.zeros(cells, np.uint8)
    for chunk, counts in rows:
        ranks[chunk * _CHUNK : (chunk + 1) * _CHUNK] = np.frombuffer(counts, np.uint8)
    return ranks


def _pair(x: np.ndarray) -> tuple[int, int]:
    """A 128-bit fingerprint of a set of hashes as two signed numbers."""
    a = int(mix64(x + np.uint64(0x3C6EF372FE94F82A)).sum())
    b = int(mix64(x ^ np.uint64(0xA54FF53A5F1D36F1)).sum())
    signed = lambda v: v - (1 << 64) if v >= 1 << 63 else v
    return signed(a), signed(b)


def prefix_length(n: int, percent: int = PERCENT) -> int:
    return n - -(-percent * n // 100) + 1


def signatures(texts: DataFrame, ranks) -> DataFrame:
    """Per document: n (set size), fingerprint f1, f2 of the set, p1, p2 of its prefix, and the prefix itself."""

    def run(batches):
        order = ranks.value
        for batch in batches:
            ids = batch.column(0).to_pylist()
            out: list[list] = [[] for _ in range(7)]

            def rows(out):
                kinds = (pa.int64(), pa.int32(), *[pa.int64()] * 4, pa.list_(pa.int64()))
                return pa.RecordBatch.from_arrays([pa.array(v, k) for v, k in zip(out, kinds, strict=True)], names=["id", "n", "f1", "f2", "p1", "p2", "prefix"])

            for i, s in shingle_sets(batch.column(1)):
                n = len(s)
                if n:
                    rank = order[s >> np.uint64(64 - SKETCH_BITS)]
                    first = s[np.argsort(rank, kind="stable")[: prefix_length(n)]]  # ties by hash: s is sorted
                    f, p = _pair(s), _pair(first)
                    values = (ids[i], n, *f, *p, first.view(np.int64))
                else:
                    values = (ids[i], 0, None, None, None, None, None)
                for to, v in zip(out, values, strict=True):
                    to.append(v)
                if len(out[0]) >= 2000:
                    yield rows(out)
                    out = [[] for _ in range(7)]
            if out[0]:
                yield rows(out)

    return texts.mapInArrow(run, "id long, n int, f1 long, f2 long, p1 long, p2 long, prefix array<long>")


def wanted_sets(ids: DataFrame, texts: DataFrame) -> DataFrame:
    """(id, held) for the ids of `ids` (want): their sets, made anew from the texts, as bytes. Repeated ids have one row each. A bitmap of bounded
    size keeps most other texts from being read into sets; what it lets through too many is asked for by nothing."""
    spark = texts.sparkSession
    bits = min(FILTER_BITS, max(16, (16 * ids.count()).bit_length()))
    cells = 1 << bits
    cell = F.pmod(F.xxhash64("want"), F.lit(cells))
    one = F.call_function("shiftleft", F.lit(1).cast("long"), F.pmod(cell, F.lit(64)).cast("int"))
    held = ids.select(F.shiftright(cell, 6).cast("int").alias("at"), one.alias("bit")).groupBy("at").agg(F.bit_or("bit").alias("bits")).toArrow()  # at most cells / 64 rows, 4.2 million
    table = np.zeros(cells // 64, np.int64)
    table[held.column("at").to_numpy()] = held.column("bits").to_numpy()
    shared = spark.sparkContext.broadcast(table)  # cells / 8 bytes, 32 MB at most

    @F.pandas_udf("boolean")
    def maybe(cell):
        x = cell.to_numpy()
        return cell.__class__((shared.value[x >> 6] >> (x & 63)) & 1 == 1)

    def sets(batches):
        for batch in batches:
            col, out, size = batch.column(0).to_pylist(), [], 0
            rows = lambda out: pa.RecordBatch.from_arrays([pa.array([i for i, _ in out], pa.int64()), pa.array([s for _, s in out], pa.binary())], names=["id", "held"])
            for i, s in shingle_sets(batch.column(1)):
                out.append((col[i], s.astype("<u8").tobytes()))
                size += len(out[-1][1])
                if size >= BLOCK_BYTES:
                    yield rows(out)
                    out, size = [], 0
            if out:
                yield rows(out)

    made = texts.where(maybe(F.pmod(F.xxhash64("id"), F.lit(cells)))).mapInArrow(sets, "id long, held binary")
    made = materialise(made, "join-sets")
    shared.unpersist()
    return made


def verified(pairs: DataFrame, texts: DataFrame) -> DataFrame:
    """The pairs (a, b) of ids whose sets reach the similarity; a is an id of many pairs, b of few."""
    spark = pairs.sparkSession
    pairs = materialise(pairs.withColumn("salt", F.pmod(F.xxhash64("b"), F.lit(SALTS)).cast("int")), "join-pairs")
    made = wanted_sets(pairs.select(F.col("a").alias("want")).union(pairs.select(F.col("b").alias("want"))), texts)

    def check(batches):
        for batch in batches:
            keep = []
            for x, y in zip(batch.column(2), batch.column(3), strict=True):
                x, y = np.frombuffer(x.as_buffer(), "<u8"), np.frombuffer(y.as_buffer(), "<u8")
                both = len(np.intersect1d(x, y, assume_unique=True))
                keep.append(100 * both >= PERCENT * (len(x) + len(y) - both))
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1)], names=["a", "b"]).filter(pa.array(keep, pa.bool_()))

    left, right = made.select(F.col("id").alias("a"), F.col("held").alias("ha")), made.select(F.col("id").alias("b"), F.col("held").alias("hb"))
    # the sets of all meet their pairs first, then the few stars' sets come to those, to each salt that a star has
    stars = left.join(pairs.select(F.col("a").alias("_a"), "salt").distinct().hint("merge"), F.col("a") == F.col("_a")).drop("_a")
    joined = pairs.hint("merge").join(right, "b").hint("merge").join(stars, ["a", "salt"]).select("a", "b", "ha", "hb")
    found = materialise(joined.mapInArrow(check, "a long, b long").distinct(), "join-links")
    release(spark, pairs, made)
    return found


# ---- blocks of documents that meet as wholes -----------------------------------------------------------------------


def overlaps(left: list[np.ndarray], right: list[np.ndarray]) -> np.ndarray:
    """How many values each set on the left shares with each on the right."""
    shape = len(left), len(right)
    total = np.zeros(shape, np.float32)  # whole numbers below 2^24
    sizes = [len(x) for x in left], [len(x) for x in right]
    tokens, of = np.unique(np.concatenate([*left, *right]), return_inverse=True)
    cut = sum(sizes[0])
    row = [np.repeat(np.arange(n), x) for n, x in zip(shape, sizes, strict=True)]
    at = [of[:cut], of[cut:]]
    times = [np.bincount(x, minlength=len(tokens)) for x in at]
    product = times[0] * times[1]
    common = np.flatnonzero(product * 16 >= shape[0] * shape[1])
    for i in range(0, len(common), 512):
        part = common[i : i + 512]
        place = np.full(len(tokens), -1)
        place[part] = np.arange(len(part))
        sides = []
        for k in (0, 1):
            has = np.zeros((shape[k], len(part)), np.float32)
            here = place[at[k]] >= 0
            has[row[k][here], place[at[k][here]]] = 1
            sides.append(has)
        total += sides[0] @ sides[1].T
    product[common] = 0
    here = [product[x] > 0 for x in at]
    (lrow, lat), (rrow, rat) = ((row[k][here[k]], at[k][here[k]]) for k in (0, 1))
    order = np.argsort(rat, kind="stable")
    rrow, first = rrow[order], np.concatenate([[0], np.cumsum(np.bincount(rat, minlength=len(tokens)))])
    n = first[lat + 1] - first[lat]
    ends = np.cumsum(n)
    flat = total.reshape(-1)
    i = 0
    while i < len(lat):
        j = max(i + 1, int(np.searchsorted(ends, (ends[i - 1] if i else 0) + 2_000_000, side="right")))
        k = n[i:j]
        within = np.arange(int(k.sum())) - np.repeat(np.cumsum(k) - k, k)
        key, c = np.unique(np.repeat(lrow[i:j] * shape[1], k) + rrow[np.repeat(first[lat[i:j]], k) + within], return_counts=True)
        flat[key] += c
        i = j
    return total


def _needed(m, n):
    """Shingles that sets of m and n must share."""
    return -(-PERCENT * (m + n) // (100 + PERCENT))


def _opened(docs) -> tuple:
    """id, gid, comp, n, tokens and sets of a block's documents."""
    values = docs.values
    numbers = [values.field(c).to_numpy(zero_copy_only=False) for c in ("id", "gid", "comp", "n")]
    tokens = values.field("tokens")
    ends, flat = tokens.offsets.to_numpy(), tokens.values.to_numpy(zero_copy_only=False)
    return *numbers, [flat[a:b] for a, b in zip(ends[:-1], ends[1:], strict=True)], [np.frombuffer(x.as_buffer(), "<u8") for x in values.field("held")]


def _spanning(left: tuple, right: tuple, same: bool, by_prefix: bool) -> list[tuple[int, int]]:
    """Links between documents of two blocks, of all that hold as many as join the same components. With by_prefix only pairs of different groups
    whose tokens meet as often as prefixes of linked sets must."""
    (ids, gid, comp, n, tokens, held), (ids2, gid2, comp2, n2, tokens2, held2) = left, right
    m, k = n[:, None].astype(np.int64), n2[None, :].astype(np.int64)
    open_ = (comp[:, None] != comp2[None, :]) & (100 * np.minimum(m, k) >= PERCENT * np.maximum(m, k))
    if same:
        open_ &= np.arange(len(ids))[:, None] < np.arange(len(ids2))[None, :]
    if by_prefix:
        open_ &= gid[:, None] != gid2[None, :]
        if open_.any():
            least = np.maximum(1, _needed(m, k) - -(-PERCENT * np.maximum(m, k) // 100) + 1)
            open_ &= overlaps(tokens, tokens2) >= least
    x, y = np.nonzero(open_)
    if not len(x):
        return []
    if len(x) > 4 * (len(ids) + len(ids2)):  # most pairs: counted together
        holds = overlaps(held, held2)[x, y] >= _needed(n[x].astype(np.int64), n2[y].astype(np.int64))
        x, y, sure = x[holds], y[holds], True
    else:
        sure = False
    parent: dict[int, int] = {}

    def root(c):
        while parent.get(c, c) != c:
            c = parent[c]
        return c

    out = []
    for i, j in zip(x.tolist(), y.tolist(), strict=True):
        a, b = root(int(comp[i])), root(int(comp2[j]))
        if a != b and (sure or len(np.intersect1d(held[i], held2[j], assume_unique=True)) >= _needed(int(n[i]), int(n2[j]))):
            parent[max(a, b)] = min(a, b)
            out.append((int(ids[i]), int(ids2[j])))
    return out


def block_links(items: DataFrame, homes: DataFrame, by_prefix: bool) -> DataFrame:
    """Links (a, b) between documents of the homes that meet. items: home, kind, id, gid, comp, n, tokens, held; homes: home, kind, home2, kind2, each
    pair once. A home's documents are dealt into blocks of bounded size, and every two blocks of homes that meet go to a worker together."""
    bytes_ = F.sum(8 * F.size("tokens") + F.length("held"))
    splits = F.ceil(F.greatest(bytes_ / BLOCK_BYTES, F.count(F.lit(1)) / BLOCK_DOCS)).cast("int")
    parts = materialise(items.groupBy("home", "kind").agg(splits.alias("splits")), "join-homes")
    dealt = items.join(parts, ["home", "kind"]).withColumn("split", F.pmod(F.xxhash64("id"), F.col("splits")).cast("int"))
    # bounded: a block has about BLOCK_BYTES
    blocks = materialise(dealt.groupBy("home", "kind", "split").agg(F.collect_list(F.struct("id", "gid", "comp", "n", "tokens", "held")).alias("docs")), "join-blocks")
    other = parts.select(F.col("home").alias("home2"), F.col("kind").alias("kind2"), F.col("splits").alias("splits2"))
    upto = lambda c: F.explode(F.sequence(F.lit(0), F.col(c) - 1))
    meet = homes.join(parts, ["home", "kind"]).join(other, ["home2", "kind2"]).withColumn("split", upto("splits")).withColumn("split2", upto("splits2"))
    same = (F.col("home") == F.col("home2")) & (F.col("kind") == F.col("kind2"))
    meet = meet.where(~same | (F.col("split") <= F.col("split2"))).select("home", "kind", "split", "home2", "kind2", "split2", (same & (F.col("split") == F.col("split2"))).alias("same"))
    second = blocks.toDF("home2", "kind2", "split2", "docs2")
    joined = meet.hint("merge").join(blocks, ["home", "kind", "split"]).hint("merge").join(second, ["home2", "kind2", "split2"]).select("docs", "docs2", "same")

    def run(batches):
        for batch in batches:
            out = []
            for left, right, same in zip(*batch.columns, strict=True):
                out += _spanning(_opened(left), _opened(right), same.as_py(), by_prefix)
            yield pa.RecordBatch.from_arrays([pa.array([p[k] for p in out], pa.int64()) for k in (0, 1)], names=["a", "b"])

    links = materialise(joined.mapInArrow(run, "a long, b long").distinct(), "join-links")
    release(items.sparkSession, parts, blocks)
    return links


def _shared_least(m, n):
    """Shingles that two sets of m and n must share at least among the first n - ceil(t max) + 1 (m - ceil(t max) + 1) of each: where one of
    them ends first, that set has ceil(t max) - 1 shingles left, while the overlap must be t / (1 + t) (m + n)."""
    overlap = F.ceil(PERCENT * (m + n) / (100 + PERCENT) - 1e-9)
    return F.greatest(F.lit(1), overlap - F.ceil(PERCENT * F.greatest(m, n) / 100 - 1e-9) + 1)


def _within(n: str, room: str):
    """A shingle at a place that leaves `room` shingles of its set, itself included, can be among the shared ones counted by _shared_least with
    a set of size n only then."""
    return PERCENT * F.col(n) <= 100 * F.col(room)


def _fits(m, n):
    """Sizes that can reach the similarity."""
    return (100 * F.least(m, n) >= PERCENT * F.greatest(m, n))


def join_classes(docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text") -> tuple[DataFrame, DataFrame]:
    """(sizes, classes): sizes has id, n, f1, f2 of every row, classes f1, f2, n, rep (smallest id of the equal sets) and comp (smallest id of the
    component)."""
    spark = docs.sparkSession
    texts = _slim(docs, id_col, text_col)
    ranks = spark.sparkContext.broadcast(count_sketch(texts))
    full = materialise(signatures(texts, ranks), "join-signatures")
    ranks.unpersist()
    sizes = materialise(full.select("id", "n", "f1", "f2"), "join-sizes")
    classes = full.where("n > 0").groupBy("f1", "f2", "n", "p1", "p2").agg(F.min("id").alias("rep"))
    classes = materialise(classes, "join-classes")
    # of equal sets one stands for all; its group is that of its prefix and size
    groups = materialise(full.where("n > 0").groupBy("p1", "p2", "n").agg(F.min("id").alias("gid"), F.first("prefix").alias("prefix")), "join-groups")
    release(spark, full)
    named = groups.select("p1", "p2", "n", "gid")
    members = materialise(classes.join(named, ["p1", "p2", "n"]).select("rep", "n", "gid"), "join-members")
    spots = groups.select("gid", "n", F.posexplode("prefix").alias("at", "token")).select("token", "gid", "n", (F.col("n") - F.col("at")).alias("room"))
    tokens = materialise(spots.groupBy("token").agg(F.count(F.lit(1)).alias("times"), F.min("gid").alias("star")).where("times > 1"), "join-tokens")
    release(spark)
    postings = materialise(spots.join(tokens, "token"), "join-postings")
    release(spark, tokens, groups)

    # round 1: each group to the star with which it shares most shingles, members to their group's first
    star = members.where("rep = gid").select(F.col("gid").alias("_star"), F.col("n").alias("star_n"))
    counted = postings.where("gid <> star").groupBy("gid", "star", "n").agg(F.count(F.lit(1)).alias("shared")).join(star, F.col("star") == F.col("_star"))
    near = counted.where(_fits(F.col("n"), F.col("star_n")) & (F.col("shared") >= _shared_least(F.col("n"), F.col("star_n"))))
    ties = near.groupBy(F.col("gid").alias("b")).agg(F.min(F.struct(-F.col("shared"), "star"))["star"].alias("a")).select("a", "b")
    inner = members.where("rep <> gid").select(F.col("gid").alias("a"), F.col("rep").alias("b"))
    links = verified(ties.union(inner), texts)
    comp = connected(links)
    placed = materialise(members.join(comp, F.col("rep") == F.col("id"), "left").select("rep", "n", "gid", F.coalesce("comp", "rep").alias("comp")), "join-placed")
    release(spark, members)

    # round 2: shingles that stand in several components, group by group
    spans = materialise(placed.groupBy("gid").agg(F.min("comp").alias("low"), F.max("comp").alias("high"), F.min("n").alias("_n")), "join-spans")
    placed_spots = postings.join(spans.select(F.col("gid").alias("_g"), "low", "high"), F.col("gid") == F.col("_g")).select("token", "gid", "n", "room", "times", "low", "high")
    placed_spots = materialise(placed_spots, "join-spots")
    release(spark, postings)
    open_tokens = placed_spots.groupBy("token").agg(F.min("low").alias("_low"), F.max("high").alias("_high")).where("_low < _high").select(F.col("token").alias("_t"))
    open_ = materialise(placed_spots.join(open_tokens, F.col("token") == F.col("_t"), "left_semi"), "join-open")
    release(spark, placed_spots)
    crowd = F.col("times") > FEW
    # how many shingles with crowds a group has besides those counted row by row
    crowds = open_.where(crowd).groupBy(F.col("gid").alias("_g")).agg(F.collect_list("token").alias("tokens"), F.max(F.struct("times", "token"))["token"].alias("home"))
    crowds = materialise(crowds, "join-crowds")
    many = crowds.select("_g", F.size("tokens").alias("many"))
    few = open_.where(~crowd).join(many, F.col("gid") == F.col("_g"), "left").select("token", "gid", "n", "room", "low", "high", F.coalesce("many", F.lit(0)).alias("many"))
    other = few.toDF("token2", "gid2", "n2", "room2", "low2", "high2", "many2")
    apart = (F.least("low", "low2") < F.greatest("high", "high2")) & _fits(F.col("n"), F.col("n2")) & _within("n2", "room") & _within("n", "room2")
    met = few.join(other, (F.col("token") == F.col("token2")) & (F.col("gid") < F.col("gid2")) & apart).groupBy("gid", "gid2", "n", "n2", "many", "many2").agg(F.count(F.lit(1)).alias("shared"))
    met = met.where(F.col("shared") + F.least("many", "many2") >= _shared_least(F.col("n"), F.col("n2"))).select("gid", "gid2")
    pairs = materialise(met.union(spans.where("low < high").select("gid", F.col("gid").alias("gid2"))), "join-group-pairs")
    asked = pairs.select(F.col("gid").alias("_g")).union(pairs.select(F.col("gid2").alias("_g"))).distinct()
    of_pairs = placed.join(asked, F.col("gid") == F.col("_g"), "left_semi").select("rep", "n", "gid", "comp", F.col("gid").alias("home"), F.lit(0).alias("kind"), F.array().cast("array<bigint>").alias("tokens"))
    of_crowds = placed.join(crowds, F.col("gid") == F.col("_g")).select("rep", "n", "gid", "comp", "home", _size_class(F.col("n")).alias("kind"), "tokens")
    wanted = of_pairs.select(F.col("rep").alias("want")).union(of_crowds.select(F.col("rep").alias("want")))
    sets = wanted_sets(materialise(wanted.distinct(), "join-wanted"), texts)
    filled = lambda x: x.join(sets, F.col("rep") == F.col("id")).select("home", "kind", "id", "gid", "comp", "n", "tokens", "held")
    at = open_.where(crowd).join(crowds.select("_g", "home"), F.col("gid") == F.col("_g")).select("token", "home", _size_class(F.col("n")).alias("kind")).distinct()
    at2 = at.toDF("token2", "home2", "kind2")
    in_order = F.struct("home", "kind") <= F.struct("home2", "kind2")
    homes = at.join(at2, (F.col("token") == F.col("token2")) & in_order & (F.abs(F.col("kind") - F.col("kind2")) <= 1)).select("home", "kind", "home2", "kind2").distinct()
    alone = pairs.select(F.col("gid").alias("home"), F.lit(0).alias("kind"), F.col("gid2").alias("home2"), F.lit(0).alias("kind2"))
    more = block_links(filled(of_pairs), alone, False)
    crowded = block_links(filled(of_crowds), homes, True)
    final = connected(links.union(more).union(crowded))
    done = placed.select("rep").join(final, F.col("rep") == F.col("id"), "left").select(F.col("rep").alias("_rep"), F.coalesce("comp", "rep").alias("comp"))
    named = materialise(classes.join(done, F.col("rep") == F.col("_rep")).select("f1", "f2", "n", "rep", "comp"), "join-named")
    release(spark, classes, placed, spans, open_, crowds, pairs, sets, links, more, crowded)
    return sizes, named


def _size_class(n):
    """A power that sets of similar size have in common or next to each other: 1.25, the largest ratio of sizes, is less than one step."""
    return F.floor(F.log(n.cast("double")) / F.log(F.lit(1.3))).cast("int")


def components(docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Per row: id, n_shingles, component_id, set_rep (smallest id with the same set).

    Texts without words (null, empty, white space) have an empty set and are linked with nothing: their own component. Rows that
    repeat an id repeat in the result. An empty table gives no rows. Ids are integers; a null id is never a component's name.
    """
    sig, classes = join_classes(docs, id_col=id_col, text_col=text_col)
    named = classes.select(F.col("f1").alias("g1"), F.col("f2").alias("g2"), F.col("n").alias("m"), "rep", "comp")
    out = sig.select("id", "n", "f1", "f2").join(named, (F.col("f1") == F.col("g1")) & (F.col("f2") == F.col("g2")) & (F.col("n") == F.col("m")), "left")
    return out.select(F.col("id").alias(id_col), F.col("n").cast("long").alias("n_shingles"), F.coalesce("comp", "id").alias("component_id"), F.coalesce("rep", "id").alias("set_rep"))


def keep_one(docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """docs without those that are linked to a smaller id: one document of each component stays (of repeated rows with the kept id, one;
    rows with a null id stay)."""
    inner, own, restored = shielded(docs)
    key = own[id_col]
    found = components(docs, id_col=id_col, text_col=text_col)
    gone = found.where(F.col(id_col) != F.col("component_id")).select(F.col(id_col).cast("long").alias("_gone")).distinct()
    left = inner.join(gone, key == F.col("_gone"), "left_anti")
    # repeats of a kept id: all rows that have no id stay, of others one
    one = left.where(key.isNotNull()).dropDuplicates([inner.columns[docs.columns.index(id_col)]])
    return one.union(left.where(key.isNull())).select(*restored)


def op1_ngram_jaccard_join(spark, sf_dir: str) -> DataFrame:
    return components(documents(spark, sf_dir))


_UPPER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ"
SQL = {
    "op1_ngram_jaccard_join": f"""
with recursive w as (
  select doc_id, list_filter(string_split_regex(translate(coalesce(text, ''), '{_UPPER}', '{_UPPER.lower()}'), '[ \\t\\n\\x0B\\f\\r]+'), lambda x: x <> '') as w from documents),
s as (
  select doc_id, list_sort(list_distinct(case when len(w) >= {WORDS} then list_transform(range(1, len(w) - {WORDS - 2}), lambda i: array_to_string(w[i:i + {WORDS - 1}], ' '))
    when len(w) > 0 then [array_to_string(w, ' ')] else [] end)) as s from w),
e as (select doc_id, len(s) as n, unnest(s) as g from s),
links as (
  select a.doc_id as a, b.doc_id as b from e a join e b on a.g = b.g and a.doc_id <> b.doc_id
  group by a.doc_id, b.doc_id, a.n, b.n having 100 * count(*) >= {PERCENT} * (a.n + b.n - count(*))),
reach(id, comp) as (select doc_id, doc_id from documents union select b, comp from reach join links on id = a),
c as (select id, min(comp) as component_id from reach group by id)
select doc_id, len(s)::bigint as n_shingles, component_id, case when len(s) > 0 then min(doc_id) over (partition by s) else doc_id end as set_rep
from s join c on doc_id = id"""
}
