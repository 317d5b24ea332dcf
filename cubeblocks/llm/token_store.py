"""Content-addressed store of token ids.

Files (Parquet, in one folder): `chunks` (digest, payload): each different chunk once; `recipes` (part, pos, doc, start, n_tokens, digests,
sizes, root), in ascending id order; `manifest` (part, n_docs, n_tokens, root): counts and the Merkle root over the roots of a part's documents, from
which a reader sees lost or changed recipes. A document's ids end with the end id. A chunk ends
where the rolling hash of the last WINDOW ids has its low bits zero, within [LEAST, MOST] ids; so an insertion changes
the chunks around it only. The payload is the ids as little-endian 16-bit (vocabularies under 65,536) or 32-bit integers.
"""

from __future__ import annotations

import hashlib
import zlib

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from .common import documents, mix64, table_path, text_chunks
from .crc import combine
from .tokens import PieceEncoder

VOCABULARY = "byte_bpe_50k.json"
END_ID = 0
WINDOW, BITS, LEAST, MOST = 16, 8, 64, 1024
#: Digests that a task remembers to send a chunk's ids once.
REMEMBERED = 500_000
#: Children of a node of a part's tree; three levels hold 2^30 documents.
FAN, LEVELS = 1024, 3


def cut_points(ids: np.ndarray, ends: np.ndarray) -> list[np.ndarray]:
    """Per document (ids[ends[i]:ends[i+1]]) the ends of its chunks, counted from the document's start."""
    gear = mix64(ids.astype(np.uint64) + np.uint64(0x632BE59BD9B4E019))
    rolled = np.zeros(len(ids), np.uint64)
    for k in range(WINDOW):
        rolled[k:] += gear[: len(ids) - k] << np.uint64(k)  # each id's random value, doubled with every step since
    marks = np.flatnonzero((rolled >> np.uint64(WINDOW - BITS) & np.uint64((1 << BITS) - 1)) == 0) + 1
    lo = np.searchsorted(marks, ends[:-1] + WINDOW)  # only windows within the document
    hi = np.searchsorted(marks, ends[1:])
    out = []
    for d in range(len(ends) - 1):
        n, last, points = int(ends[d + 1] - ends[d]), 0, []
        for m in [*(marks[lo[d] : hi[d]] - ends[d]).tolist(), n]:
            while m - last > MOST:
                last += MOST
                points.append(last)
            if m - last >= LEAST or m == n and m > last:
                points.append(m)
                last = m
        out.append(np.asarray(points, np.int64))
    return out


def _digest(data: bytes) -> bytes:
    return hashlib.blake2b(data, digest_size=16).digest()


def merkle_root(leaves: list[bytes]) -> bytes:
    """Root of the binary hash tree over the leaves; an odd node moves up as it is."""
    level = leaves
    while len(level) > 1:
        level = [_digest(b"\x01" + b"".join(level[i : i + 2])) if i + 1 < len(level) else level[i] for i in range(0, len(level), 2)]
    return level[0] if level else _digest(b"")


def _encode(docs: DataFrame, id_col: str, text_col: str, vocabulary: str, wide: bool) -> DataFrame:
    """Rows for chunks (digest, payload; once per task) and documents (doc, n_tokens, digests, sizes, root), under a key of their own each."""

    def run(batches):
        encoder = PieceEncoder.get(vocabulary)
        context = TaskContext.get()
        task, row, sent = context.partitionId() if context else 0, 0, set()
        for batch in batches:
            ids_in = batch.column(0).to_pylist()
            for first, texts, offsets in text_chunks(batch.column(1)):
                flat, ends = encoder.ids(texts, offsets)
                ends = ends + np.arange(len(ends))
                ids = np.full(int(ends[-1]), END_ID, np.uint32)
                keep = np.ones(len(ids), bool)
                keep[ends[1:] - 1] = False
                ids[keep] = flat
                if not wide and len(ids) and ids.max() > 0xFFFF:
                    raise ValueError("token store: ids beyond 16 bits need wide=True")
                data = ids.astype("<u4" if wide else "<u2").tobytes()
                unit = 4 if wide else 2
                keys, docs_, n, digests, sizes, roots, payloads = [], [], [], [], [], [], []
                for d, points in enumerate(cut_points(ids, ends)):
                    begin, leaves, lens = int(ends[d]), [], []
                    a = 0
                    for b in points.tolist():
                        payload = data[(begin + a) * unit : (begin + b) * unit]
                        leaves.append(x := _digest(payload))
                        lens.append(b - a)
                        a = b
                        if x not in sent:
                            if len(sent) >= REMEMBERED:
                                sent.clear()
                            sent.add(x)
                            for to, value in ((keys, x), (docs_, None), (n, None), (digests, None), (sizes, None), (roots, None), (payloads, payload)):
                                to.append(value)
                    row += 1
                    for to, value in ((keys, _digest(f"{task}/{row}".encode())), (docs_, ids_in[first + d]), (n, a), (digests, leaves), (sizes, lens), (roots, merkle_root(leaves)), (payloads, None)):
                        to.append(value)
                yield pa.RecordBatch.from_arrays(
                    [pa.array(keys, pa.binary()), pa.array(docs_, batch.column(0).type), pa.array(n, pa.int64()), pa.array(digests, pa.list_(pa.binary())), pa.array(sizes, pa.list_(pa.int32())), pa.array(roots, pa.binary()), pa.array(payloads, pa.binary())],
                    names=["key", "doc", "n_tokens", "digests", "sizes", "root", "payload"],
                )

    kind = docs.schema[id_col].dataType.simpleString()
    slim = docs.select(F.col(id_col).alias("_id"), F.col(text_col).alias("_text"))
    return slim.mapInArrow(run, f"key binary, doc {kind}, n_tokens long, digests array<binary>, sizes array<int>, root binary, payload binary")


def write_store(docs: DataFrame, path: str, *, id_col: str = "doc_id", text_col: str = "text", vocabulary: str = VOCABULARY, wide: bool = False) -> str:
    """Encode docs and write the store to `path`; returns the path. Null text counts as empty; repeated rows and ids are documents of their own
    (null ids first); an empty table gives empty files."""
    spark = docs.sparkSession
    rows = _encode(docs, id_col, text_col, vocabulary, wide)
    # one shuffle: a chunk sent by several tasks meets itself; a document's row has a key of its own
    once = rows.repartition("key").withColumn("_rn", F.row_number().over(W.partitionBy("key").orderBy("doc"))).where("_rn = 1").drop("_rn")
    once.withColumn("kind", F.when(F.col("payload").isNotNull(), "chunk").otherwise("doc")).write.partitionBy("kind").option("compression", "zstd").parquet(f"{path}/parts")
    schema = "key binary, doc {}, n_tokens long, digests array<binary>, sizes array<int>, root binary, payload binary, kind string".format(docs.schema[id_col].dataType.simpleString())
    found = spark.read.schema(schema).parquet(f"{path}/parts").where("kind = 'doc'").select("doc", "n_tokens", "digests", "sizes", "root", "key")
    placed = found.repartitionByRange("doc", "key").sortWithinPartitions("doc", "key").withColumn("part", F.spark_partition_id())
    placed.write.option("compression", "zstd").parquet(f"{path}/placed")
    placed = spark.read.schema(placed.schema).parquet(f"{path}/placed")
    totals = placed.groupBy("part").agg(F.sum("n_tokens").alias("_tokens"))
    # one row per written part
    begins = totals.select(F.col("part").alias("_part"), F.coalesce(F.sum("_tokens").over(W.orderBy("part").rowsBetween(W.unboundedPreceding, -1)), F.lit(0).cast("long")).alias("_begin"))
    before = W.partitionBy("part").orderBy("doc", "key")
    recipes = placed.join(begins, F.col("part") == F.col("_part")).withColumn("pos", F.row_number().over(before)).withColumn("start", F.col("_begin") + F.coalesce(F.sum("n_tokens").over(before.rowsBetween(W.unboundedPreceding, -1)), F.lit(0).cast("long")))
    recipes = recipes.select("part", "pos", "doc", "start", "n_tokens", "digests", "sizes", "root")
    recipes.write.option("compression", "zstd").parquet(f"{path}/recipes")
    manifest_of(spark.read.schema(recipes.schema).parquet(f"{path}/recipes")).write.parquet(f"{path}/manifest")
    return path


def manifest_of(recipes: DataFrame) -> DataFrame:
    """Per part: n_docs, n_tokens and the root of a tree over its documents' roots in their order, FAN children to a node."""
    level = recipes.select("part", F.col("pos").cast("long").alias("at"), F.lit(1).cast("long").alias("n_docs"), "n_tokens", F.hex("root").alias("root"))
    for _ in range(LEVELS):
        children = F.transform(F.sort_array(F.collect_list(F.struct("at", "root"))), lambda x: x["root"])  # FAN at most
        level = level.groupBy("part", F.expr(f"(at - 1) div {FAN} + 1").alias("up")).agg(F.sum("n_docs").alias("n_docs"), F.sum("n_tokens").alias("n_tokens"), F.sha2(F.array_join(children, "."), 256).alias("root"))
        level = level.withColumnRenamed("up", "at")
    return level.drop("at")


def check_manifest(spark: SparkSession, path: str) -> None:
    """Raises where the recipes are not those that the manifest lists."""
    stored, made = spark.read.parquet(f"{path}/manifest"), manifest_of(spark.read.parquet(f"{path}/recipes"))
    named = [F.col(c).alias(f"_{c}") for c in made.columns]
    wrong = stored.join(made.select(*named), F.col("part") == F.col("_part"), "full").where(~F.struct("part", "n_docs", "n_tokens", "root").eqNullSafe(F.struct("_part", "_n_docs", "_n_tokens", "_root")))
    if not wrong.isEmpty():
        raise ValueError("token store: the recipes do not match the manifest")


def chunk_files(spark: SparkSession, path: str) -> DataFrame:
    return spark.read.schema("key binary, payload binary, kind string").parquet(f"{path}/parts").where("kind = 'chunk'").select(F.col("key").alias("digest"), "payload")


def read_store(spark: SparkSession, path: str, *, wide: bool = False) -> DataFrame:
    """Per document: doc, start, n_tokens, ids_crc32, from the stored bytes. Raises where the recipes are not those of the manifest, or where bytes, recipe
    and Merkle root do not agree.

    The chunks are read where they lie: each one's digest and CRC-32 are made anew from its bytes, the recipes take those, and a
    document's CRC-32 is composed of its chunks'. Ids themselves do not move.
    """
    check_manifest(spark, path)
    recipes = spark.read.parquet(f"{path}/recipes")

    def summed(batches):
        for batch in batches:
            payloads = batch.column(1).to_pylist()
            crcs = [zlib.crc32(np.frombuffer(p, "<u4" if wide else "<u2").astype("<u4").tobytes()) for p in payloads]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array([_digest(p) for p in payloads], pa.binary()), pa.array(crcs, pa.int64()), pa.array([len(p) // (4 if wide else 2) for p in payloads], pa.int64())], names=["digest", "again", "crc", "n"])

    chunks = chunk_files(spark, path).mapInArrow(summed, "digest binary, again binary, crc long, n long")
    uses = recipes.select("part", "pos", F.posexplode("digests").alias("i", "digest"))
    found = uses.join(chunks, "digest", "left").groupBy("part", "pos").agg(F.sort_array(F.collect_list(F.struct("i", "again", "crc", "n"))).alias("_chunks"))
    whole = recipes.join(found, ["part", "pos"]).select("doc", "start", "n_tokens", "root", F.col("_chunks.again").alias("leaves"), F.col("_chunks.crc").alias("crcs"), F.col("_chunks.n").alias("ns"))

    def verified(batches):
        for batch in batches:
            leaves, roots, tokens = batch.column(4).to_pylist(), batch.column(3).to_pylist(), batch.column(2).to_pylist()
            ns = batch.column(6).to_pylist()
            for a, r, t, n in zip(leaves, roots, tokens, ns, strict=True):
                if None in a or merkle_root(a) != r or sum(n) != t:
                    raise ValueError("token store: a document's chunks do not match its recipe")
            lens = np.array([len(a) for a in leaves], np.int64)
            first = np.cumsum(lens) - lens
            crcs = np.array([x for c in batch.column(5).to_pylist() for x in c], np.uint64)
            sizes = np.array([4 * x for c in ns for x in c], np.int64)
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), batch.column(2), pa.array(combine(crcs, sizes, first).astype(np.int64))], names=["doc", "start", "n_tokens", "ids_crc32"])

    return whole.mapInArrow(verified, f"doc {recipes.schema['doc'].dataType.simpleString()}, start long, n_tokens long, ids_crc32 long")


def read_ids(spark: SparkSession, path: str, *, wide: bool = False) -> DataFrame:
    """Per document: doc, start, ids (array<int>), put together from the chunks."""
    recipes = spark.read.parquet(f"{path}/recipes")
    uses = recipes.select("part", "pos", F.posexplode("digests").alias("i", "digest"))
    parts = uses.join(chunk_files(spark, path), "digest").groupBy("part", "pos").agg(F.transform(F.sort_array(F.collect_list(F.struct("i", "payload"))), lambda x: x["payload"]).alias("payloads"))
    joined = recipes.join(parts, ["part", "pos"]).select("doc", "start", "payloads")

    def glue(batches):
        for batch in batches:
            ids = [np.frombuffer(b"".join(p), "<u4" if wide else "<u2").astype(np.int32) for p in batch.column(2).to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(ids, pa.list_(pa.int32()))], names=["doc", "start", "ids"])

    return joined.mapInArrow(glue, f"doc {recipes.schema['doc'].dataType.simpleString()}, start long, ids array<int>")


def op5_token_store(spark, sf_dir: str) -> DataFrame:
    path = write_store(documents(spark, sf_dir), table_path(spark, "token-store"))
    return read_store(spark, path).withColumnRenamed("doc", "doc_id")
