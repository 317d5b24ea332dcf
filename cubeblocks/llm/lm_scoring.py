"""Language-model scoring with a weighted backoff automaton, learnt from the corpus itself.

Tokens are words (A-Z lower-cased) and one end per document. The lowest order is the smoothed unigram (c + 0.5) / (N + 0.5 (V + 1)) over
*all* training words. States of the automaton are the start and every training word; an arc is every pair seen in training, however
large the corpus. An arc weighs log10 of the interpolated, absolutely discounted bigram; a state's failure arc weighs log10 of the mass left for the
root, which is DISCOUNT times its arcs by its count. The probabilities of a state sum to 1.

Data flow: texts are read once into blocks (a row holds the word numbers of some thousand documents, its different words and their
training counts). The automaton is a table dealt by hash ranges. Two rounds ask it: each block sends its different pairs with their training counts, range by
range, and gets the corpus' counts back in the same order; one block of those with a pair is told that it owns it. The second round does so
for words, with their owned pairs. Neither vocabulary, arcs nor texts have to fit anywhere as a whole. Words and pairs are 64-bit hashes.
"""

from __future__ import annotations

import zlib

import numpy as np
import pyarrow as pa
import pyarrow.compute  # noqa: F401
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import by_block, documents, hash_words, materialise, mix64, release, text_chunks

#: No least share of the training tokens: every training word is a state, every training pair an arc.
STATE_SHARE = ARC_SHARE = 0.0
DISCOUNT = 0.75
FOLDS, HELD_OUT = 5, 1
#: Text bytes and documents of a block.
BLOCK_BYTES, BLOCK_DOCS = 16 << 20, 16_384
END, START = np.uint64(0xE17D_0000_0000_E17D), np.uint64(0x57A7_0000_0000_57A7)
#: Hash ranges: about so many tokens in each, so many at least.
RANGE_TOKENS, RANGES = 1 << 21, 64


def fold_of(doc_id) -> int:
    """crc32 of the id's text modulo FOLDS; a null id has the empty text."""
    return zlib.crc32(b"" if doc_id is None else str(doc_id).encode()) % FOLDS


def _pack(at: np.ndarray) -> tuple[bytes, bytes]:
    """Word numbers as 16-bit values with the large ones apart."""
    large = at >= 0xFFFF
    return np.where(large, 0xFFFF, at).astype("<u2").tobytes(), at[large].astype("<u4").tobytes()


def _unpack(small: bytes, large: bytes) -> np.ndarray:
    at = np.frombuffer(small, "<u2").astype(np.int64)
    at[at == 0xFFFF] = np.frombuffer(large, "<u4")
    return at


def blocks_of(docs: DataFrame, id_col: str, text_col: str) -> DataFrame:
    """Rows (block, ids, ends, words, train, small, large): ids and token ends of its documents, different words by falling count with their training counts, and
    the packed word numbers of all tokens."""

    def run(batches):
        context = TaskContext.get()
        task, made = context.partitionId() if context else 0, 0
        ids, hashes, counts, size = [], [], [], 0

        def block():
            tokens, n = np.concatenate(hashes), np.concatenate(counts)
            words, inverse, times = np.unique(tokens, return_inverse=True, return_counts=True)
            order = np.argsort(-times, kind="stable")
            rank = np.empty(len(order), np.int64)
            rank[order] = np.arange(len(order))
            at = rank[inverse]
            learn = np.repeat(np.array([fold_of(i) != HELD_OUT for i in ids]), n)
            train = np.bincount(at[learn], minlength=len(words)).astype("<i4")
            small, large = _pack(at)
            values = [[task << 20 | made], [ids], [np.cumsum(n).astype("<i8").tobytes()], [words[order].astype("<u8").tobytes()], [train.tobytes()], [small], [large]]
            return pa.RecordBatch.from_arrays([pa.array(v, t) for v, t in zip(values, kinds, strict=True)], names=names)

        names = ["block", "ids", "ends", "words", "train", "small", "large"]
        kinds = None
        for batch in batches:
            kinds = [pa.int64(), pa.list_(batch.column(0).type), *[pa.binary()] * 5]
            id_list = batch.column(0).to_pylist()
            for first, data, offsets in text_chunks(batch.column(1)):
                found, ends = hash_words(data, offsets)
                n = np.diff(ends)
                tokens = np.full(len(found) + len(n), END, np.uint64)
                tokens[np.arange(len(found)) + np.repeat(np.arange(len(n)), n)] = found
                hashes.append(tokens)
                counts.append(n + 1)
                ids += id_list[first : first + len(n)]
                size += int(offsets[-1] - offsets[0])
                if size >= BLOCK_BYTES or len(ids) >= BLOCK_DOCS:
                    yield block()
                    made += 1
                    ids, hashes, counts, size = [], [], [], 0
        if ids:
            yield block()

    kind = docs.schema[id_col].dataType.simpleString()
    slim = docs.select(F.col(id_col).alias("_id"), F.col(text_col).alias("_text"))
    return slim.mapInArrow(run, f"block long, ids array<{kind}>, ends binary, words binary, train binary, small binary, large binary")


class Pairs:
    """A block's different pairs by rising hash: before, word: their word numbers (`start` for the start); n: training counts; of: the pair of each token."""

    def __init__(self, ids: list, ends: np.ndarray, words: np.ndarray, at: np.ndarray):
        self.start = len(words)
        before = np.empty_like(at)
        before[1:] = at[:-1]
        before[np.append(0, ends[:-1])] = self.start
        key, of = np.unique(before * max(1, self.start) + at, return_inverse=True)
        before, word = np.divmod(key, max(1, self.start))
        hashes = np.append(words, START)
        mixed = mix64(hashes[before] + mix64(hashes[word]) * np.uint64(0x9FB21C651E98DF25))
        order = np.argsort(mixed)
        rank = np.empty(len(order), np.int64)
        rank[order] = np.arange(len(order))
        self.hashes, self.before, self.word, self.of = mixed[order], before[order], word[order], rank[of]
        learn = np.repeat(np.array([fold_of(i) != HELD_OUT for i in ids]), np.diff(ends, prepend=0))
        self.n = np.bincount(self.of[learn], minlength=len(order))


def _block(columns) -> tuple:
    """ids, ends, words, train and word numbers of tokens from the columns ids, ends, words, train, small, large of a block."""
    ids, ends, words, train, small, large = columns
    return ids, np.frombuffer(ends, "<i8"), np.frombuffer(words, "<u8"), np.frombuffer(train, "<i4").astype(np.int64), _unpack(small, large)


_BLOCK = ["ids", "ends", "words", "train", "small", "large"]
_SENT = "range long, block long, hashes binary, n binary, arcs binary"
_REPLY = "block long, kind int, range long, size int, n binary, owned binary, arcs binary, tokens long, words long"


def _squeezed(x: np.ndarray) -> bytes:
    """Whole numbers in planes of bytes, compressed; nothing for zeros only."""
    return zlib.compress(np.ascontiguousarray(x.astype("<i8").view(np.uint8).reshape(-1, 8).T).tobytes(), 1) if x.any() else b""


def _loosened(data: bytes, n: int) -> np.ndarray:
    return np.ascontiguousarray(np.frombuffer(zlib.decompress(data), np.uint8).reshape(8, -1).T).view("<i8").reshape(-1) if data else np.zeros(n, np.int64)


def _sent(block: int, hashes: np.ndarray, n: np.ndarray, arcs: np.ndarray, ranges: int) -> pa.Table:
    """Rows of _SENT: rising hashes cut into ranges, with training counts and owned pairs."""
    of = ((hashes >> np.uint64(32)) * np.uint64(ranges)) >> np.uint64(32)
    first = np.flatnonzero(np.diff(of, prepend=np.uint64(ranges)))
    cuts = list(zip(first.tolist(), [*first[1:].tolist(), len(hashes)], strict=True))
    hashes = hashes.astype("<u8")
    # differences in planes of bytes, so that the high zeros go when the shuffle is compressed
    planes = [np.diff(hashes[a:b], prepend=np.uint64(0)).view(np.uint8).reshape(-1, 8).T.tobytes() for a, b in cuts]
    values = [pa.array(of[first].astype(np.int64)), pa.array(np.full(len(first), block, np.int64)), pa.array(planes, pa.binary())]
    values += [pa.array([_squeezed(x[a:b]) for a, b in cuts], pa.binary()) for x in (n, arcs)]
    return pa.Table.from_arrays(values, names=["range", "block", "hashes", "n", "arcs"])


def _replies(kind: int):
    """For the rows of a range: the corpus' counts and arcs of each hash, whether the row owns it (the first that saw it in training does), and on the
    range's first row its training tokens and different training words."""

    def run(table: pa.Table) -> pa.Table:
        table = table.sort_by("block")
        hashes = [np.cumsum(np.frombuffer(x, np.uint8).reshape(8, -1).T.copy().view("<u8").reshape(-1), dtype=np.uint64) for x in table.column("hashes").to_pylist()]
        cuts = np.cumsum([len(x) for x in hashes])[:-1]
        n, arcs = (np.concatenate([_loosened(x, len(h)) for x, h in zip(table.column(c).to_pylist(), hashes, strict=True)]) for c in ("n", "arcs"))
        distinct, of = np.unique(np.concatenate(hashes), return_inverse=True)
        count, t = (np.bincount(of, weights=x, minlength=len(distinct)).astype(np.int64) for x in (n, arcs))
        learnt = np.flatnonzero(n)
        owned = np.zeros(len(of), np.uint8)
        owned[learnt[np.unique(of[learnt], return_index=True)[1]]] = 1
        split = lambda x, pack: pa.array([pack(p) for p in np.split(x, cuts)], pa.binary())
        bits = lambda x: np.packbits(x).tobytes()
        sums = [pa.array([x] + [0] * (len(table) - 1), pa.int64()) for x in (int(count.sum()), int((count > 0).sum()))]
        values = [table.column("block"), pa.array(np.full(len(table), kind, np.int32)), table.column("range"), pa.array([len(x) for x in hashes], pa.int32()), split(count[of], _squeezed), split(owned, bits), split(t[of], _squeezed), *sums]
        return pa.Table.from_arrays(values, names=["block", "kind", "range", "size", "n", "owned", "arcs", "tokens", "words"])

    return run


def _answer(replies: pa.Table, kind: int) -> list[np.ndarray]:
    """n, owned and arcs of a block's hashes of a kind, in the order in which they were sent."""
    rows = replies.filter(pa.compute.equal(replies.column("kind"), kind)).sort_by("range")
    sizes, packed = rows.column("size").to_pylist(), [rows.column(c).to_pylist() for c in ("n", "owned", "arcs")]
    bits = lambda x, n: np.unpackbits(np.frombuffer(x, np.uint8), count=n)
    return [np.concatenate([read(x, n) for x, n in zip(column, sizes, strict=True)]) for column, read in zip(packed, (_loosened, bits, _loosened), strict=True)]


def learn(blocks: DataFrame) -> DataFrame:
    """Rows of _REPLY: kind 0 answers the blocks' pairs, kind 1 their words and, as the last of them, the start."""
    size, n = blocks.agg(F.coalesce(F.sum(F.length("small")), F.lit(0)), F.count(F.lit(1))).first()
    ranges = max(RANGES, -(-size // 2 // RANGE_TOKENS))

    def pairs(batches):
        for batch in batches:
            for row in range(len(batch)):
                block, *columns = (c[row].as_py() for c in batch.columns)
                ids, ends, words, _, at = _block(columns)
                found = Pairs(ids, ends, words, at)
                yield from _sent(block, found.hashes, found.n, np.zeros(len(found.n)), ranges).to_batches()

    def words_of(left: pa.Table, right: pa.Table) -> pa.Table:
        ids, ends, words, train, at = _block([left.column(c)[0].as_py() for c in _BLOCK])
        found = Pairs(ids, ends, words, at)
        arcs = np.bincount(found.before[_answer(right, 0)[1] == 1], minlength=len(words) + 1)
        hashes = np.append(words, START)
        order = np.argsort(hashes)
        return _sent(left.column("block")[0].as_py(), hashes[order], np.append(train, 0)[order], arcs[order], ranges)

    spark, slim = blocks.sparkSession, blocks.select("block", *_BLOCK)
    # as many partitions as there are ranges and blocks, so that a task stays small however many there are
    of_pairs = materialise(slim.mapInArrow(pairs, _SENT).repartition(ranges, "range").groupBy("range").applyInArrow(_replies(0), _REPLY), "lm-pairs")
    release(spark)
    of_words = by_block(slim, of_pairs, n).applyInArrow(words_of, _SENT).repartition(ranges, "range").groupBy("range").applyInArrow(_replies(1), _REPLY)
    of_words = materialise(of_words, "lm-words")
    release(spark)
    return of_pairs.unionAll(of_words)


def score(docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Per row: id, held_out, n_tokens, n_known, train_tokens, base_score, score.

    Null text counts as empty (its one token is the end); repeated rows are learnt and scored each; an empty table gives no rows.
    """
    blocks = materialise(blocks_of(docs, id_col, text_col), "lm-blocks")
    replies = learn(blocks)
    tokens, vocabulary = (int(x) for x in replies.where("kind = 1").agg(*[F.coalesce(F.sum(c), F.lit(0)) for c in ("tokens", "words")]).first())
    kind = docs.schema[id_col].dataType.simpleString()

    def scored(left: pa.Table, right: pa.Table) -> pa.Table:
        ids, ends, words, _, at = _block([left.column(c)[0].as_py() for c in _BLOCK])
        found, pair = Pairs(ids, ends, words, at), _answer(right, 0)[0]
        order = np.argsort(np.append(words, START))
        c, arcs = np.zeros(len(order), np.int64), np.zeros(len(order), np.int64)
        c[order], _, arcs[order] = _answer(right, 1)
        unigram = (c[:-1] + 0.5) / (tokens + 0.5 * (vocabulary + 1))
        seen = c.copy()
        seen[-1] = c[np.flatnonzero(words == END)[0]]  # a training document has one start and one end
        a = found.before
        # a state without arcs leaves everything to the root
        rest = np.where(arcs > 0, DISCOUNT * arcs / np.maximum(seen, 1), 1.0)
        held = np.maximum(pair - DISCOUNT, 0.0) / np.maximum(seen[a], 1)
        weight = np.log10(held + rest[a] * unigram[found.word])[found.of]
        first = np.concatenate([[0], ends[:-1]])
        total = lambda x: np.add.reduceat(x, first)
        return pa.table(
            {
                "_id": pa.array(ids, left.schema.field("ids").type.value_type),
                "held_out": pa.array([fold_of(i) == HELD_OUT for i in ids]),
                "n_tokens": pa.array((ends - first).astype(np.int64)),
                "n_known": pa.array(total((c[:-1] > 0)[at].astype(np.int64))),
                "train_tokens": pa.array(np.full(len(ids), tokens)),
                "base_score": pa.array(total(np.log10(unigram)[at])),
                "score": pa.array(total(weight)),
            }
        )

    out = by_block(blocks.select("block", *_BLOCK), replies, blocks.count()).applyInArrow(scored, f"_id {kind}, held_out boolean, n_tokens long, n_known long, train_tokens long, base_score double, score double")
    return out.withColumnRenamed("_id", id_col)


def op8_lm_scoring(spark, sf_dir: str) -> DataFrame:
    return score(documents(spark, sf_dir))
