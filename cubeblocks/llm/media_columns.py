"""Media columns: AVI motion-JPEG in a binary column, timed clip rows out of it, and texts carried as such files."""

from __future__ import annotations

import hashlib
import struct
import zlib

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .avi import Avi, histograms, padded, shots, write_avi
from .common import documents
from .tokens import slices_of

_CLIP = "struct<clip: int, first_frame: int, n_frames: int, start_s: double, end_s: double, undecoded: int>"


def clips_of(avi: Avi) -> list[dict]:
    found = shots(histograms(avi.luma()))
    bad = getattr(avi, "undecoded", [])
    return [{"clip": i, "first_frame": a, "n_frames": n, "start_s": a / avi.fps, "end_s": (a + n) / avi.fps, "undecoded": sum(a <= x < a + n for x in bad)} for i, (a, n) in enumerate(found)]


def text_to_avi(docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Per row: _id, n_bytes, media: the text's UTF-8 bytes as an AVI file. Null text counts as empty (one frame of padding)."""

    def run(batches):
        for batch in batches:
            for first, part in slices_of([t or "" for t in batch.column(1).to_pylist()], 4_000_000):
                raw = [t.encode() for t in part]
                yield pa.RecordBatch.from_arrays([batch.column(0).slice(first, len(part)), pa.array([len(r) for r in raw], pa.int64()), pa.array([write_avi(padded(r)) for r in raw], pa.binary())], names=["_id", "n_bytes", "media"])

    kind = docs.schema[id_col].dataType.simpleString()
    return docs.select(F.col(id_col).alias("_id"), F.col(text_col).alias("_text")).mapInArrow(run, f"_id {kind}, n_bytes long, media binary")


def clip_rows(media: DataFrame, *, id_col: str, media_col: str = "media") -> DataFrame:
    """One row per shot: id, clip, first_frame, n_frames, start_s, end_s, undecoded (its frames that cannot be decoded). Null, empty and broken files give no rows."""

    def run(batches):
        for batch in batches:
            rows = []
            for data in batch.column(1).to_pylist():
                try:
                    rows.append(clips_of(Avi(data)) if data else [])
                except (ValueError, LookupError, ArithmeticError, StopIteration, MemoryError, struct.error):
                    rows.append([])
            kind = pa.list_(pa.struct([("clip", pa.int32()), ("first_frame", pa.int32()), ("n_frames", pa.int32()), ("start_s", pa.float64()), ("end_s", pa.float64()), ("undecoded", pa.int32())]))
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(rows, kind)], names=["_id", "clips"])

    kind = media.schema[id_col].dataType.simpleString()
    found = media.select(F.col(id_col).alias("_id"), F.col(media_col).alias("_media")).mapInArrow(run, f"_id {kind}, clips array<{_CLIP}>")
    return found.select(F.col("_id").alias(id_col), F.inline("clips"))


def carried_digests(media: DataFrame) -> DataFrame:
    """Per row of text_to_avi: what its bytes hold when read back, and the shots found in its decoded frames."""

    def run(batches):
        for batch in batches:
            out = [[] for _ in range(6)]
            for data in batch.column(2).to_pylist():
                avi = Avi(data)
                payload = avi.units().tobytes()
                clips = clips_of(avi)
                listed = ",".join(f"{c['start_s']:.2f}-{c['end_s']:.2f}" for c in clips)
                longest = max(c["n_frames"] for c in clips)
                feature = f"frames={len(avi.frames)};fps={avi.fps:g};shots={len(clips)};longest={longest};clips={zlib.crc32(listed.encode()):08x}"
                for to, v in zip(out, (len(payload), hashlib.sha256(payload).hexdigest(), zlib.crc32(payload[-32:]), len(data), hashlib.sha256(data).hexdigest(), feature), strict=True):
                    to.append(v)
            kinds = (pa.int64(), pa.string(), pa.int64(), pa.int64(), pa.string(), pa.string())
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), *[pa.array(v, k) for v, k in zip(out, kinds, strict=True)]], names=["_id", "n_bytes", "payload_bytes", "payload_sha256", "tail_crc32", "media_bytes", "media_sha256", "feature"])

    kind = media.schema["_id"].dataType.simpleString()
    return media.mapInArrow(run, f"_id {kind}, n_bytes long, payload_bytes long, payload_sha256 string, tail_crc32 long, media_bytes long, media_sha256 string, feature string")


def op7_avi_motion_jpeg(spark, sf_dir: str) -> DataFrame:
    return carried_digests(text_to_avi(documents(spark, sf_dir))).withColumnRenamed("_id", "doc_id")
