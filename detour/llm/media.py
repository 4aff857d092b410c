"""Media columns: text payloads stored as progressive JPEG, read back, and described.

``store`` turns a binary column into streams; ``decode_images`` turns any column of JPEG streams
into full-resolution RGB tensors (height, width and bytes in row order). ``digest`` does the round
trip for a text column: UTF-8 bytes, zero-padded to a positive multiple of 64, are stored
losslessly as quantised coefficients, read back from the stored bytes, and decoded to an image
whose features are computed.

Null texts are empty and give one block of zeros. Streams that aren't JPEG, are cut or altered so that they can't be
decoded, or ask for more blocks than they have bits give a null tensor. Equal texts give equal values, repeated rows
included. ``digest`` ignores extra columns; the others keep them, but for those named as the added ones. Memory holds
one payload and its image at a time, so a very long text takes as much as it needs alone. Empty tables give empty results.
"""

from __future__ import annotations

import hashlib
import struct
import zlib

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, functions as F, types as T

from detour.llm import jpeg

BLOCK = 64
#: What decoding raises on streams that are cut, altered or no JPEG.
BROKEN = (ArithmeticError, LookupError, RuntimeError, StopIteration, TypeError, ValueError, struct.error)
DIGEST = "doc_id long, n_bytes long, payload_bytes long, payload_sha256 string, tail_crc32 long, media_bytes long, media_sha256 string, feature string"


def padded(data: bytes) -> bytes:
    return data + b"\0" * (max(BLOCK, -(-len(data) // BLOCK) * BLOCK) - len(data))


def image_feature(rgb: np.ndarray) -> str:
    """Size, mean colour, and a hash of which cells of a 4x4 grid are brighter than the mean."""
    h, w, _ = rgb.shape
    luma = rgb[:, :, 1]
    cell = luma[: h // 4 * 4, : w // 4 * 4].reshape(4, h // 4, 4, w // 4).mean((1, 3))
    bits = "".join("1" if v else "0" for v in (cell > cell.mean()).ravel())
    mean = np.add.reduce(rgb.reshape(-1, 3), 0, dtype=np.int64) // (h * w)
    return f"{w}x{h}:{mean[0]}-{mean[1]}-{mean[2]}:{int(bits, 2):04x}"


def _plus(df: DataFrame, *added: tuple[str, str]) -> T.StructType:
    out = T.StructType(list(df.schema.fields))
    for name, kind in added:
        out.add(name, kind)
    return out


def _without(df: DataFrame, *names: str) -> DataFrame:
    return df.select(*[c for c in df.columns if c.lower() not in names])


def _unused(cols: list[str]) -> str:
    """A name that is longer than any of these."""
    return "payload" + "_" * max(map(len, cols), default=0)


def store(df: DataFrame, data: Column, name: str = "media") -> DataFrame:
    """df with a column of progressive streams that hold the bytes of ``data``; a column of that name is replaced."""
    base = _without(df, name)
    cols = base.columns

    def run(batches):
        for b in batches:
            made = [jpeg.encode_payload(padded(v or b"")) for v in b.column(b.num_columns - 1).to_pylist()]
            yield pa.RecordBatch.from_arrays([*b.columns[:-1], pa.array(made, pa.binary())], names=[*cols, name])

    return df.select(*cols, data.cast("binary").alias(_unused(cols))).mapInArrow(run, _plus(base, (name, "binary")))


def decode_images(df: DataFrame, media: str = "media") -> DataFrame:
    """df with height, width and rgb (bytes in row order) of each stream; columns of those names are replaced."""
    base = _without(df, "height", "width", "rgb")
    cols = base.columns

    def image(data):
        try:
            return jpeg.Decoder(data).rgb()
        except BROKEN:
            return None

    def run(batches):
        for b in batches:
            images = [image(v) if v is not None else None for v in b.column(b.num_columns - 1).to_pylist()]
            yield pa.RecordBatch.from_arrays([
                *b.columns[:-1], pa.array([None if x is None else x.shape[0] for x in images], pa.int32()),
                pa.array([None if x is None else x.shape[1] for x in images], pa.int32()), pa.array([None if x is None else x.tobytes() for x in images], pa.binary()),
            ], names=[*cols, "height", "width", "rgb"])

    return df.select(*cols, F.col(media).alias(_unused(cols))).mapInArrow(run, _plus(base, ("height", "integer"), ("width", "integer"), ("rgb", "binary")))


def _digest(batches):
    for b in batches:
        ids, texts = b.column(0), b.column(1)
        step = 256
        for lo in range(0, len(ids), step):
            rows = [[] for _ in range(7)]
            for t in texts.slice(lo, step):
                data = (t.as_py() or "").encode("utf-8", "surrogatepass")
                stored = jpeg.encode_payload(padded(data))
                d = jpeg.Decoder(stored)
                back = jpeg.payload_of(d)
                values = (len(data), len(back), hashlib.sha256(back).hexdigest(), zlib.crc32(back[-BLOCK:]), len(stored), hashlib.sha256(stored).hexdigest(), image_feature(d.rgb()))
                for r, v in zip(rows, values):
                    r.append(v)
            kinds = (pa.int64(), pa.int64(), pa.string(), pa.int64(), pa.int64(), pa.string(), pa.string())
            yield pa.RecordBatch.from_arrays([ids.slice(lo, step), *(pa.array(r, k) for r, k in zip(rows, kinds))], names=[x.split()[0] for x in DIGEST.split(", ")])


def digest(docs: DataFrame) -> DataFrame:
    """The round trip of every text: sizes, digests of payload and stored form, and a feature."""
    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text")).mapInArrow(_digest, DIGEST)
