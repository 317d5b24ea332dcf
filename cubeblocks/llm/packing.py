"""Packing documents into sequences by length patterns.

Documents longer than a sequence are cut into full pieces (the first one takes the rest). Only the histogram of piece lengths, one number
per length up to the sequence's, reaches the driver. There all patterns of up to three lengths that fill a sequence exactly are
enumerated, their repeat counts fitted to the histogram by non-negative least squares (accelerated projected gradients), rounded within
what there is, and what remains is packed best-fit, longest first, also in counts. A pattern's slots claim ranges of ranks among the
pieces of a length, so every piece finds its sequence and place by its rank alone.
"""

from __future__ import annotations

import zlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from .common import documents, materialise, text_chunks
from .tokens import PieceEncoder

VOCABULARY = "byte_bpe_50k.json"
SEQUENCE = 2048
END_ID = 0
ROUNDS = 300
#: Pieces of a length that are ranked together, about: a common length has as many slices as that takes.
SLICE = 500


def enumerate_patterns(lengths: np.ndarray, size: int) -> np.ndarray:
    """All a >= b >= c (0: unused) of the given lengths with a + b + c = size, as rows."""
    there = np.zeros(size + 1, bool)
    there[lengths] = True
    there[0] = True
    rows = []
    for a in np.flatnonzero(there)[1:]:
        b = np.arange(0, min(a, size - a) + 1)
        c = size - a - b
        ok = (c >= 0) & (c <= b) & there[b] & there[np.maximum(c, 0)]
        rows.append(np.stack([np.full(int(ok.sum()), a), b[ok], c[ok]], 1))
    return np.concatenate(rows) if rows else np.zeros((0, 3), np.int64)


def fit_counts(patterns: np.ndarray, histogram: np.ndarray, rounds: int = ROUNDS) -> np.ndarray:
    """x >= 0 minimising the squared gap between the lengths used and the histogram; short lengths, easily packed later, weigh less."""
    n = len(histogram)
    weight = np.where(np.arange(n) >= n // 8, 1.0, 0.3)
    weight[0] = 0.0
    target = histogram * weight

    def used(x):
        return sum(np.bincount(patterns[:, k], weights=x, minlength=n) for k in range(3)) * weight

    def back(r):
        r = r * weight
        return r[patterns[:, 0]] + r[patterns[:, 1]] + r[patterns[:, 2]]

    v = np.ones(len(patterns))
    for _ in range(8):  # largest eigenvalue, for the step
        v = back(used(v))
        v /= np.linalg.norm(v) or 1.0
    step = 1.0 / max(1e-9, 1.05 * float(v @ back(used(v))))
    x = np.zeros(len(patterns))
    y, t = x, 1.0
    for _ in range(rounds):
        nxt = np.maximum(0.0, y - step * back(used(y) - target))
        t2 = (1 + np.sqrt(1 + 4 * t * t)) / 2
        y = nxt + (t - 1) / t2 * (nxt - x)
        x, t = nxt, t2
    return x


def plan(histogram: np.ndarray, size: int = SEQUENCE) -> list[tuple[list[int], int]]:
    """(lengths of a sequence, number of such sequences) that use the histogram (counts by length, index 0 unused) up exactly."""
    left = histogram.astype(np.int64).copy()
    groups: list[tuple[list[int], int]] = []
    if left[size]:
        groups.append(([size], int(left[size])))
        left[size] = 0
    lengths = np.flatnonzero(left)
    patterns = enumerate_patterns(lengths, size)
    if len(patterns):
        x = fit_counts(patterns, left)
        for i in np.argsort(-x, kind="stable")[: int((x >= 0.5).sum())]:
            parts, times = np.unique(patterns[i][patterns[i] > 0], return_counts=True)
            m = min(int(round(x[i])), int((left[parts] // times).min()))
            if m > 0:
                left[parts] -= times * m
                groups.append(([int(v) for v in patterns[i] if v], m))
    return groups + best_fit(left, size)


def best_fit(left: np.ndarray, size: int) -> list[tuple[list[int], int]]:
    """Best fit, longest first, on counts: equal sequences are handled as one group with a number."""
    open_: list[list[tuple[list[int], int]]] = [[] for _ in range(size + 1)]
    count = np.zeros(size + 1, np.int64)
    for length in range(size, 0, -1):
        c = int(left[length])
        while c:
            spaces = np.flatnonzero(count[length:])
            if len(spaces):
                space = int(spaces[0]) + length
                parts, m = open_[space].pop()
                take = min(c, m)
                if m > take:
                    open_[space].append((parts, m - take))
                count[space] -= take
                new, rest = parts + [length], space - length
                c -= take
            else:
                each = size // length
                take, fill = (c // each, each) if c >= each else (1, c)
                new, rest = [length] * fill, size - fill * length
                c -= take * fill
            open_[rest].append((new, take))
            count[rest] += take
    return [g for space in open_ for g in space]


def slots(groups: list[tuple[list[int], int]], size: int) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """The plan as slots sorted by (length, first rank): bounds by length, first rank, first sequence, offset."""
    nxt = np.zeros(size + 1, np.int64)
    rows, sequence = [], 0
    for parts, m in groups:
        at = 0
        for length in parts:
            rows.append((length, nxt[length], sequence, at))
            nxt[length] += m
            at += length
        sequence += m
    table = np.array(sorted(rows), np.int64).reshape(-1, 4)
    return np.searchsorted(table[:, 0], np.arange(size + 2)), table[:, 1].copy(), table[:, 2].copy(), table[:, 3].copy()


def cut_pieces(docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", vocabulary: str = VOCABULARY, size: int = SEQUENCE) -> DataFrame:
    """Per piece: _id, piece, start, length, ids_crc32. Null text counts as empty: its one piece is the end id."""

    def run(batches):
        encoder = PieceEncoder.get(vocabulary)
        for batch in batches:
            for first, texts, offsets in text_chunks(batch.column(1)):
                flat, ends = encoder.ids(texts, offsets)
                doc, piece, start, length, crc = [], [], [], [], []
                for d in range(len(offsets) - 1):
                    data = flat[ends[d] : ends[d + 1]].astype("<u4").tobytes() + END_ID.to_bytes(4, "little")
                    n = len(data) // 4
                    a, b, p = 0, n % size or min(n, size), 0
                    while a < n:
                        doc.append(first + d)
                        piece.append(p)
                        start.append(a)
                        length.append(b - a)
                        crc.append(zlib.crc32(data[4 * a : 4 * b]))
                        a, b, p = b, b + size, p + 1
                yield pa.RecordBatch.from_arrays([batch.column(0).take(pa.array(doc, pa.int64())), pa.array(piece, pa.int32()), pa.array(start, pa.int64()), pa.array(length, pa.int64()), pa.array(crc, pa.int64())], names=["_id", "piece", "start", "length", "ids_crc32"])

    kind = docs.schema[id_col].dataType.simpleString()
    slim = docs.select(F.col(id_col).alias("_id"), F.col(text_col).alias("_text"))
    return slim.mapInArrow(run, f"_id {kind}, piece int, start long, length long, ids_crc32 long")


def pack(docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", vocabulary: str = VOCABULARY, size: int = SEQUENCE) -> DataFrame:
    """Per piece: id, piece, start, length, ids_crc32, sequence_id, offset. Null text counts as empty; a text of any length is cut whole; an empty table
    gives no rows; repeated rows are packed each; other columns of docs are not looked at."""
    spark = docs.sparkSession
    pieces = materialise(cut_pieces(docs, id_col=id_col, text_col=text_col, vocabulary=vocabulary, size=size), "pack-pieces")
    histogram = np.zeros(size + 1, np.int64)
    for length, n in pieces.groupBy("length").agg(F.count(F.lit(1))).collect():  # at most `size` rows
        histogram[length] = n
    slices = F.array(*[F.lit(int(x)) for x in 1 + histogram // SLICE])[F.col("length").cast("int")]
    tagged = pieces.withColumn("_slice", F.pmod(F.xxhash64("_id", "piece", "ids_crc32"), slices))
    counts = materialise(tagged.groupBy("length", "_slice").agg(F.count(F.lit(1)).alias("_n")), "pack-counts")
    bounds, rank0, sequence0, offset0 = slots(plan(histogram, size), size)
    shared = spark.sparkContext.broadcast((bounds, rank0, sequence0, offset0))  # slots of patterns over `size` lengths: no more with more documents
    begin = W.partitionBy("length").orderBy("_slice").rowsBetween(W.unboundedPreceding, -1)
    begins = counts.select(F.col("length").alias("_len"), F.col("_slice").alias("_sl"), F.coalesce(F.sum("_n").over(begin), F.lit(0).cast("long")).alias("_begin"))
    within = W.partitionBy("length", "_slice").orderBy("_id", "piece", "start", "ids_crc32")
    ranked = tagged.withColumn("_row", F.row_number().over(within)).join(begins, (F.col("length") == F.col("_len")) & (F.col("_slice") == F.col("_sl")))
    ranked = ranked.select("_id", "piece", "start", "length", "ids_crc32", (F.col("_begin") + F.col("_row") - 1).alias("_rank"))

    def place(batches):
        bounds, rank0, sequence0, offset0 = shared.value
        for batch in batches:
            length, rank = batch.column(3).to_numpy(), batch.column(5).to_numpy()
            at = np.empty(len(length), np.int64)
            for v in np.unique(length):
                on = np.flatnonzero(length == v)
                a, b = bounds[v], bounds[v + 1]
                at[on] = a + np.searchsorted(rank0[a:b], rank[on], side="right") - 1
            yield pa.RecordBatch.from_arrays([*batch.columns[:5], pa.array(sequence0[at] + rank - rank0[at]), pa.array(offset0[at])], names=["_id", "piece", "start", "length", "ids_crc32", "sequence_id", "offset"])

    kind = docs.schema[id_col].dataType.simpleString()
    return ranked.mapInArrow(place, f"_id {kind}, piece int, start long, length long, ids_crc32 long, sequence_id long, offset long").withColumnRenamed("_id", id_col)


def op9_best_fit_packing(spark, sf_dir: str) -> DataFrame:
    return pack(documents(spark, sf_dir))
