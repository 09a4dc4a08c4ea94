"""Operator 8: media columns as progressive JPEG files.

A text's bytes, filled with 255 to a positive multiple of 576, travel as the file's
coefficients (the unit in which the format is lossless). Reading accumulates the scans into
coefficient arrays, gives the bytes back and, after an inverse transform and chroma
upsampling, a full-resolution RGB tensor from which the features come.

The query writes the files to a table in the shared folder first and reads that table back;
its result holds the tensors beside the digests.

Defined results: null text is empty (one fill of 576 bytes); equal texts give equal files and
features; repeated rows are each encoded; a very long text is one file, coded and read in one
task, and leaves it in a batch of its own; further columns are ignored unless ``carry`` names
them, and a carried column named like one of the result's own ends in _in; an empty table
gives an empty result."""
from __future__ import annotations

import hashlib
import zlib
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import BinaryType, IntegerType, LongType, StringType, StructField, StructType

from ranklists.llm import common, jpeg

FILL, UNIT = b"\xff", 576
#: Rows of a batch of texts, and bytes of files or tensors after which a batch ends.
BATCH, BATCH_BYTES = 2000, 4 << 20
_ARROW = {"long": pa.int64(), "integer": pa.int32(), "string": pa.string(), "binary": pa.binary()}


def payload_of(text: bytes | None) -> bytes:
    raw = text or b""
    return raw + FILL * (max(UNIT, -(-len(raw) // UNIT) * UNIT) - len(raw))


def _mapped(rows: DataFrame, back: dict[str, str], made: str, one: Callable[[bytes | None], tuple]) -> DataFrame:
    """The frame's columns but for the last, under the names in ``back``, and the columns ``made``
    that ``one`` gives for the last one's value. Batches end at BATCH_BYTES of bytes made."""
    kept = rows.drop(rows.columns[-1])
    out = StructType([*kept.schema.fields, *_columns(made)])
    kinds = [_ARROW[f.dataType.typeName()] for f in _columns(made)]
    names = out.names

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            k = batch.num_columns - 1
            held, size, at = [], 0, 0
            for r, value in enumerate(batch.column(k)):
                held.append(one(value.as_py()))
                size += sum(len(x) for x in held[-1] if isinstance(x, bytes))
                if size >= BATCH_BYTES or r + 1 == batch.num_rows:
                    cols = [pa.array([h[i] for h in held], kind) for i, kind in enumerate(kinds)]
                    yield pa.RecordBatch.from_arrays([*(c.slice(at, len(held)) for c in batch.columns[:k]), *cols], names)
                    held, size, at = [], 0, r + 1

    return rows.mapInArrow(run, out).withColumnsRenamed(back)


def _columns(made: str) -> list[StructField]:
    kinds = {"long": LongType(), "int": IntegerType(), "string": StringType(), "binary": BinaryType()}
    return [StructField(n, kinds[kind]) for n, kind in (x.split() for x in made.split(", "))]


def encode_texts(df: DataFrame, text: str = "text", carry: tuple[str, ...] = ("doc_id",)) -> DataFrame:
    """Carried columns, n_bytes and media (the file)."""
    rows, back = common.carried(df, carry, ("n_bytes", "media"))
    rows = rows.select(*back, F.col(text).cast("binary").alias("_raw"))
    return _mapped(rows, back, "n_bytes long, media binary", lambda raw: (len(raw or b""), jpeg.write(payload_of(raw))))


def decode_media(df: DataFrame, media: str = "media", carry: tuple[str, ...] = ("doc_id",)) -> DataFrame:
    """Carried columns, payload, height, width and tensor (height x width x 3 bytes)."""
    rows, back = common.carried(df, carry, ("payload", "height", "width", "tensor"))

    def one(stored: bytes) -> tuple:
        image = jpeg.read(stored)
        tensor = jpeg.rgb(image)
        return jpeg.carried(image), tensor.shape[0], tensor.shape[1], tensor.tobytes()

    return _mapped(rows.select(*back, media), back, "payload binary, height int, width int, tensor binary", one)


def feature_of(tensor: np.ndarray) -> str:
    """Size, sums of the three channels and the sum of steps between neighbours in a row: whole numbers, so equal everywhere."""
    sums = tensor.reshape(-1, 3).sum(0, dtype=np.int64)
    green = tensor[:, :, 1].astype(np.int16)
    return f"{tensor.shape[1]}x{tensor.shape[0]}:{':'.join(map(str, sums.tolist()))}:{int(np.abs(np.diff(green, axis=1)).sum(dtype=np.int64))}"


DIGEST = "payload_bytes long, payload_sha256 string, tail_crc32 long, media_bytes long, media_sha256 string, feature string, height int, width int, tensor binary"


def described(df: DataFrame, media: str = "media", carry: tuple[str, ...] = ("doc_id", "n_bytes")) -> DataFrame:
    """Reads files: carried columns, digests of payload and file, features and the tensor."""
    rows, back = common.carried(df, carry, tuple(x.split()[0] for x in DIGEST.split(", ")))

    def one(stored: bytes) -> tuple:
        image = jpeg.read(stored)
        raw, tensor = jpeg.carried(image), jpeg.rgb(image)
        return len(raw), hashlib.sha256(raw).hexdigest(), zlib.crc32(raw[-32:]), len(stored), hashlib.sha256(stored).hexdigest(), feature_of(tensor), tensor.shape[0], tensor.shape[1], tensor.tobytes()

    return _mapped(rows.select(*back, media), back, DIGEST, one)


def digest(df: DataFrame, text: str = "text", carry: tuple[str, ...] = ("doc_id",)) -> DataFrame:
    """Files written as a table of the shared folder, read back and described."""
    stored = common.settle(encode_texts(df, text, carry), BATCH, "zstd")  # files of text halve
    return described(stored, carry=tuple(stored.columns[:-1]))


def op8_progressive_media(spark: SparkSession, sf_dir: str) -> DataFrame:
    return digest(common.documents(spark, sf_dir))
