"""Helpers shared by the operators: tables, stages written to the shared folder, byte-level text hashing."""

from __future__ import annotations

import os
import tempfile
import uuid

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_dir(spark: SparkSession) -> str:
    """The folder every executor sees; a temporary one only where a session of one machine names none (tests)."""
    found = spark.conf.get("spark.checkpoint.dir", None)
    if not found:
        if not spark.sparkContext.master.startswith("local"):
            raise ValueError("spark.checkpoint.dir must name a folder that driver and executors share")
        found = os.path.join(tempfile.gettempdir(), "lazydoc-shared")
        spark.conf.set("spark.checkpoint.dir", found)
    return found.rstrip("/")


def staged(df: DataFrame, tag: str) -> DataFrame:
    """Write ``df`` to the shared folder and read it back: cuts the lineage and survives lost executors."""
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/stage/{tag}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def drop_staged(df: DataFrame | None) -> None:
    """Remove a staged table that nothing reads any more."""
    if df is None:
        return
    jvm = df.sparkSession._jvm
    conf = df.sparkSession._jsparkSession.sessionState().newHadoopConf()
    for folder in {f.rsplit("/", 1)[0] for f in df.inputFiles()}:
        path = jvm.org.apache.hadoop.fs.Path(folder)
        path.getFileSystem(conf).delete(path, True)


def doc_bucket(column: str, modulus: int):
    """crc32 of the id written as text, modulo ``modulus`` (null ids: remainder of the empty text)."""
    return F.crc32(F.coalesce(F.col(column).cast("string"), F.lit("")).cast("binary")) % modulus


def appended(df: DataFrame, fields: dict[str, str]):
    """Schema of ``df`` with ``fields`` (name -> DDL type) put at the end; a column of the same name is replaced."""
    from pyspark.sql.types import StructField, StructType, _parse_datatype_string

    kept = [f for f in df.schema.fields if f.name not in fields]
    new = [StructField(n, _parse_datatype_string(t), True) for n, t in fields.items()]
    return df.select(*[F.col(f"`{f.name}`") for f in kept]), StructType(kept + new)


# ---------------------------------------------------------------------------------------------- bytes

_U = np.uint64
SPACES = b" \t\n\r\x0b\x0c"


def mix(x: np.ndarray, seed: int = 0) -> np.ndarray:
    """A 64-bit finaliser over unsigned words."""
    x = x ^ _U(seed & 0xFFFFFFFFFFFFFFFF)
    x = (x ^ (x >> _U(33))) * _U(0xFF51AFD7ED558CCD)
    x = (x ^ (x >> _U(33))) * _U(0xC4CEB9FE1A85EC53)
    return x ^ (x >> _U(33))


def _byte_table() -> np.ndarray:
    values = mix(np.arange(1, 257, dtype=np.uint64) * _U(0x9E3779B97F4A7C15)) | _U(1)
    for upper in range(65, 91):
        values[upper] = values[upper + 32]
    for space in SPACES:
        values[space] = 0
    return values


_BYTES = _byte_table()
_PLACES = mix(np.arange(1, 4097, dtype=np.uint64) * _U(0xD6E8FEB86659FD93)) | _U(1)


def _places(longest: int) -> np.ndarray:
    if longest <= len(_PLACES):
        return _PLACES
    return mix(np.arange(1, longest + 1, dtype=np.uint64) * _U(0xD6E8FEB86659FD93)) | _U(1)


def word_hashes(texts: list[bytes | None]) -> tuple[np.ndarray, np.ndarray]:
    """64-bit hashes of all words (runs without ASCII white space, A-Z lowered) of a list of UTF-8 texts,
    and the offsets of each text's words, one more than there are texts."""
    joined = b" ".join(t or b"" for t in texts) + b" "
    sizes = np.fromiter((len(t or b"") + 1 for t in texts), np.int64, len(texts))
    raw = np.frombuffer(joined, np.uint8)
    values = _BYTES[raw]
    inside = values != 0
    begins = np.flatnonzero(inside & ~np.concatenate(([False], inside[:-1])))
    ends = np.cumsum(sizes)
    offsets = np.concatenate(([0], np.searchsorted(begins, ends))).astype(np.int64)
    if not len(begins):
        return np.zeros(0, np.uint64), offsets
    spans = np.diff(np.append(begins, len(raw)))
    place = np.arange(begins[0], len(raw)) - np.repeat(begins, spans)
    # white space weighs nothing, so a run of it may share the last place
    table = _places(int(min(spans.max(), len(raw))))
    hashes = np.add.reduceat(values[begins[0]:] * table[place], begins - begins[0])
    return mix(hashes), offsets


def chunks(sizes, limit: int):
    """Split consecutive items into slices whose sizes sum to about ``limit`` (an item larger than it stands alone)."""
    start, total = 0, 0
    for i, n in enumerate(sizes):
        if total and total + n > limit:
            yield start, i
            start, total = i, 0
        total += n
    if start < len(sizes):
        yield start, len(sizes)
