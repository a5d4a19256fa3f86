"""Shared helpers: Arrow batch mapping, word splitting, document columns."""

from __future__ import annotations

import ctypes
import gc
import hashlib
from collections.abc import Callable, Iterable, Iterator

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.pandas.types import to_arrow_schema

from scanspark.cluster import ship

DOCUMENT_COLUMNS = ("doc_id", "text", "lang", "source", "n_chars")


_KEPT: dict[str, Callable[[], None]] = {}
_SERVES: list[str] = [""]


def keeps(operator: str, free: Callable[[], None]) -> None:
    """Register how to drop what an operator keeps between tasks in a Python worker (memos, tables)."""
    _KEPT[operator] = free


def claim(operator: str) -> None:
    """Called where a task begins. Workers live longer than an operator: what the others kept in this one goes, so
    that a job of several operators needs the memory of the largest, not of all."""
    if _SERVES[0] == operator:
        return
    for name, free in _KEPT.items():
        if name != operator:
            free()
    _SERVES[0] = operator
    trim()
    pa.set_memory_pool(pa.system_memory_pool())  # gives large buffers back at once


def trim() -> None:
    """Give memory that is not in use back to the system."""
    gc.collect()
    pa.default_memory_pool().release_unused()
    try:
        ctypes.CDLL(None).malloc_trim(0)
    except (OSError, AttributeError):  # another C library
        pass


def fresh(name: str, taken: Iterable[str]) -> str:
    """A column name like ``name`` that is not taken, in any case of letters."""
    used = {c.lower() for c in taken}
    while name.lower() in used:
        name += "_"
    return name


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


#: Rows whose texts are Python objects at a time.
ROWS = 1000


def parts_of(batches: Iterator[pa.RecordBatch], rows: int = ROWS) -> Iterator[pa.RecordBatch]:
    """Few rows at a time, since what is made of texts takes several times their bytes."""
    for b in batches:
        for at in range(0, b.num_rows, rows):
            yield b.slice(at, rows)


def map_rows(df: DataFrame, make: Callable[[], Callable[[dict], dict]], schema: str | T.StructType) -> DataFrame:
    """Apply ``make()(columns) -> columns`` to each Arrow batch; ``make`` runs once per task."""
    ship(df.sparkSession)
    kind = T._parse_datatype_string(schema) if isinstance(schema, str) else schema
    arrow = to_arrow_schema(kind)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        work = make()
        for batch in parts_of(batches):
            out = work({n: batch.column(i) for i, n in enumerate(batch.schema.names)})
            yield pa.RecordBatch.from_arrays([pa.array(out[f.name], type=f.type) if not isinstance(out[f.name], pa.Array) else out[f.name].cast(f.type) for f in arrow], schema=arrow)

    return df.mapInArrow(run, kind)


def map_stream(df: DataFrame, run: Callable[[Iterator[pa.RecordBatch]], Iterator[dict]], schema: str) -> DataFrame:
    """Apply a generator over the batches of a partition that yields dicts of columns."""
    ship(df.sparkSession)
    kind = T._parse_datatype_string(schema)
    arrow = to_arrow_schema(kind)

    def go(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for out in run(batches):
            yield pa.RecordBatch.from_arrays([pa.array(out[f.name], type=f.type) for f in arrow], schema=arrow)

    return df.mapInArrow(go, kind)


def texts(column: pa.Array) -> list[str]:
    """Column of strings as Python strings, null as empty."""
    return [x if x is not None else "" for x in column.to_pylist()]


def sha256(data: bytes | str) -> str:
    return hashlib.sha256(data.encode() if isinstance(data, str) else data).hexdigest()


def space_words(data: bytes) -> list[bytes]:
    """Maximal runs without space or the control characters 9 to 13 (what bytes.split cuts at)."""
    return data.split()


_ALNUM = bytes(0x20 if b < 0x30 or 0x3A <= b <= 0x40 or 0x5B <= b <= 0x60 or 0x7B <= b <= 0x7F else b + 32 if 0x41 <= b <= 0x5A else b for b in range(256))


def alnum_words(text: str) -> list[bytes]:
    """ASCII-lower-cased runs of ASCII letters, digits and non-ASCII characters."""
    return text.encode().translate(_ALNUM).split()


def row_key(df: DataFrame, id_col: str, text_col: str) -> Column:
    """Key of a row by id and content, so that rows that repeat an id stay apart."""
    return F.xxhash64(F.col(id_col), F.coalesce(F.col(text_col), F.lit("")))
