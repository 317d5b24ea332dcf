"""Token counts without ids: pieces are counted once per distinct pre-token and joined to per-document pre-token frequencies.

A pre-token is a word between ASCII white space, which the vocabulary's own rules never cross and whose white space they drop. Texts are read once
into blocks: a row holds the different pre-tokens of some thousand documents and, per document, how often each occurs. Each block sends its
pre-tokens, dealt by hash, to the ranges of one corpus-wide table; a range counts the pieces of each different pre-token once, whichever blocks ask, and
replies in the order asked. A block joins the replies to its frequencies and sums. Neither ids nor the table of all pre-tokens exist in one place.
"""

from __future__ import annotations

import itertools
import os
import zlib

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import by_block, documents, materialise

VOCABULARY = "word_bpe_49k.json"
LIMIT = 2048
#: Text bytes and documents of a block; pre-tokens asked of a range, about, and ranges at least.
BLOCK_BYTES, BLOCK_DOCS = 16 << 20, 16_384
RANGE_WORDS, RANGES = 1 << 19, 64


class PieceCounter:
    """Numbers of pieces of single pre-tokens."""

    _open: dict[str, PieceCounter] = {}

    def __init__(self, vocabulary: str):
        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        from cubeblocks import _tokenizer_assets
        from tokenizers import Tokenizer

        self.tokenizer = Tokenizer.from_file(vocabulary if os.path.sep in vocabulary else _tokenizer_assets.path(vocabulary))
        self.tokenizer.no_truncation()
        self.tokenizer.no_padding()

    @classmethod
    def get(cls, vocabulary: str) -> PieceCounter:
        if vocabulary not in cls._open:
            cls._open[vocabulary] = cls(vocabulary)
        return cls._open[vocabulary]

    def count(self, words: list[bytes]) -> np.ndarray:
        encode = getattr(self.tokenizer, "encode_batch_fast", self.tokenizer.encode_batch)
        out = np.zeros(len(words), np.int64)
        for i in range(0, len(words), 8192):
            part = [w.decode() for w in words[i : i + 8192]]
            out[i : i + len(part)] = [len(e.ids) for e in encode(part, add_special_tokens=False)]
        return out


def _small(x: np.ndarray, kind: str) -> tuple[bytes, bytes]:
    """Whole numbers in the small unsigned kind, compressed in planes of bytes, and those that do not fit apart."""
    most, width = np.iinfo(kind).max, np.dtype(kind).itemsize
    large = x >= most
    small = np.where(large, most, x).astype(kind)
    return zlib.compress(np.ascontiguousarray(small.view(np.uint8).reshape(-1, width).T).tobytes(), 1), x[large].astype("<u4").tobytes()


def _whole(small: bytes, large: bytes, kind: str) -> np.ndarray:
    planes = np.frombuffer(zlib.decompress(small), np.uint8).reshape(np.dtype(kind).itemsize, -1)
    out = np.ascontiguousarray(planes.T).view(kind).reshape(-1).astype(np.int64)
    out[out == np.iinfo(kind).max] = np.frombuffer(large, "<u4")
    return out


def _steps(x: np.ndarray, ends: np.ndarray) -> np.ndarray:
    """Differences within each document's rising numbers (documents end at `ends`), its first number as it is."""
    steps = np.diff(x, prepend=0)
    starts = np.concatenate([[0], ends[:-1]])[np.diff(ends, prepend=0) > 0]
    steps[starts] = x[starts]
    return steps


def _walked(steps: np.ndarray, ends: np.ndarray) -> np.ndarray:
    total, n = np.cumsum(steps), np.diff(ends, prepend=0)
    starts = np.concatenate([[0], ends[:-1]])
    before = np.concatenate([[0], total])[starts]
    return total - np.repeat(before, n)


_BLOCK = ["ids", "sizes", "ends", "words", "at", "at_large", "times", "times_large"]
_ASKED = "range int, block long, words binary"
_REPLY = "range int, block long, counts binary, counts_large binary"


class _Numbers(dict):
    """Numbers keys as they come."""

    def __missing__(self, key):
        self[key] = n = len(self)
        return n


def blocks_of(docs: DataFrame, id_col: str, text_col: str) -> DataFrame:
    """Rows (block, n_words, and _BLOCK): ids and text bytes of the documents, the different pre-tokens by falling use, and per document the rising numbers
    (as steps) and times of its own, document after document up to `ends`."""

    def run(batches):
        context = TaskContext.get()
        task, made, kinds = context.partitionId() if context else 0, 0, None
        ids, sizes, known, found, size = [], [], _Numbers(), [], 0

        def block():
            at, n = np.concatenate(found), np.fromiter(map(len, found), np.int64, len(found))
            order = np.argsort(-np.bincount(at, minlength=len(known)), kind="stable")
            rank = np.empty(len(order), np.int64)
            rank[order] = np.arange(len(order))
            pair, times = np.unique(np.repeat(np.arange(len(ids)), n) << 32 | rank[at], return_counts=True)
            ends = np.cumsum(np.bincount(pair >> 32, minlength=len(ids)))
            words = list(known)
            packed = zlib.compress(b"\n".join([words[i] for i in order.tolist()]), 1)
            values = [task << 20 | made, len(words), ids, np.asarray(sizes, "<i8").tobytes(), ends.astype("<i8").tobytes(), packed, *_small(_steps(pair & 0xFFFFFFFF, ends), "<u2"), *_small(times, "u1")]
            return pa.RecordBatch.from_arrays([pa.array([v], k) for v, k in zip(values, kinds, strict=True)], names=["block", "n_words", *_BLOCK])

        for batch in batches:
            kinds = [pa.int64(), pa.int64(), pa.list_(batch.column(0).type), *[pa.binary()] * 7]
            for i, text in zip(batch.column(0).to_pylist(), batch.column(1), strict=True):
                data = text.as_buffer().to_pybytes() if text.is_valid else b""
                words = data.split()  # at the six ASCII white-space characters
                found.append(np.fromiter(map(known.__getitem__, words), np.int64, len(words)))
                ids.append(i)
                sizes.append(len(data))
                size += len(data)
                if size >= BLOCK_BYTES or len(ids) >= BLOCK_DOCS:
                    yield block()
                    made += 1
                    ids, sizes, known, found, size = [], [], _Numbers(), [], 0
        if ids:
            yield block()

    kind = docs.schema[id_col].dataType.simpleString()
    slim = docs.select(F.col(id_col).alias("_id"), F.col(text_col).alias("_text"))
    return slim.mapInArrow(run, f"block long, n_words long, ids array<{kind}>, {', '.join(f'{c} binary' for c in _BLOCK[1:])}")


def _listed(packed: bytes) -> list[bytes]:
    data = zlib.decompress(packed)
    return data.split(b"\n") if data else []


def _ranges_of(words: list[bytes], ranges: int) -> np.ndarray:
    return np.fromiter(map(zlib.crc32, words), np.int64, len(words)) * ranges >> 32


def piece_counts(blocks: DataFrame, vocabulary: str, ranges: int) -> DataFrame:
    """Rows of _REPLY: for each block and range the pieces of the block's pre-tokens there, in the block's order."""

    def ask(batches):
        for batch in batches:
            for block, packed in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                words = _listed(packed)
                of = _ranges_of(words, ranges)
                order = np.argsort(of, kind="stable")
                cuts = np.flatnonzero(np.diff(of[order], prepend=-1)).tolist()
                at = order.tolist()
                rows = [(int(of[at[a]]), zlib.compress(b"\n".join([words[i] for i in at[a:b]]), 1)) for a, b in zip(cuts, [*cuts[1:], len(at)][: len(cuts)], strict=True)]
                yield pa.RecordBatch.from_arrays([pa.array([r for r, _ in rows], pa.int32()), pa.array([block] * len(rows), pa.int64()), pa.array([w for _, w in rows], pa.binary())], names=["range", "block", "words"])

    def reply(table: pa.Table) -> pa.Table:
        lists = [_listed(w) for w in table.column("words").to_pylist()]
        known = dict.fromkeys(itertools.chain.from_iterable(lists))
        known = dict(zip(known, PieceCounter.get(vocabulary).count(list(known)).tolist(), strict=True))  # once for all blocks
        counts = [_small(np.fromiter(map(known.__getitem__, words), np.int64, len(words)), "u1") for words in lists]
        return pa.Table.from_arrays([table.column("range"), table.column("block"), *[pa.array([c[k] for c in counts], pa.binary()) for k in (0, 1)]], names=["range", "block", "counts", "counts_large"])

    return blocks.select("block", "words").mapInArrow(ask, _ASKED).repartition(ranges, "range").groupBy("range").applyInArrow(reply, _REPLY)


def count_tokens(docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", vocabulary: str = VOCABULARY, limit: int = LIMIT) -> DataFrame:
    """Per row: id, n_bytes, n_tokens, over_limit. vocabulary: a file whose rules drop white space and never cross it.

    Null text counts as empty (0 tokens); texts and words of any length count whole; repeated rows give repeated rows; an empty table gives no rows;
    other columns of docs are not looked at.
    """
    blocks = materialise(blocks_of(docs, id_col, text_col), "count-blocks")
    asked, n_blocks = blocks.agg(F.coalesce(F.sum("n_words"), F.lit(0)), F.count(F.lit(1))).first()
    ranges = max(RANGES, -(-asked // RANGE_WORDS))
    replies = piece_counts(blocks, vocabulary, ranges)

    def summed(left: pa.Table, right: pa.Table) -> pa.Table:
        ids, *packed = (left.column(c)[0].as_py() for c in _BLOCK)
        sizes, ends = (np.frombuffer(x, "<i8") for x in packed[:2])
        words, at, times = _listed(packed[2]), _walked(_whole(packed[3], packed[4], "<u2"), ends), _whole(packed[5], packed[6], "u1")
        right = right.sort_by("range")
        counts = np.zeros(len(words), np.int64)
        if len(right):
            order = np.argsort(_ranges_of(words, ranges), kind="stable")
            counts[order] = np.concatenate([_whole(c, x, "u1") for c, x in zip(right.column("counts").to_pylist(), right.column("counts_large").to_pylist(), strict=True)])
        total = np.concatenate([[0], np.cumsum(times * counts[at])])[np.concatenate([[0], ends])]
        n = np.diff(total)
        return pa.table({"_id": pa.array(ids, left.schema.field("ids").type.value_type), "n_bytes": pa.array(sizes), "n_tokens": pa.array(n), "over_limit": pa.array(n > limit)})

    kind = docs.schema[id_col].dataType.simpleString()
    out = by_block(blocks, replies, n_blocks).applyInArrow(summed, f"_id {kind}, n_bytes long, n_tokens long, over_limit boolean")
    return out.withColumnRenamed("_id", id_col)


def op6_token_counts(spark, sf_dir: str) -> DataFrame:
    return count_tokens(documents(spark, sf_dir))
