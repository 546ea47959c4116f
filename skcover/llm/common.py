"""Helpers shared by the training-data operators: shared tables, word rules, Arrow loops."""

from __future__ import annotations

import ctypes
import tempfile
import uuid
from collections import defaultdict
from collections.abc import Iterable, Iterator

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: Words are the runs between these characters; bytes.split() splits at exactly the same six.
SPACE = r"[\x20\x09-\x0D]"
WORD = r"[^\x20\x09-\x0D]+"

#: Rows whose texts are handled together inside one Python task hold about this many characters.
SLICE_CHARS = 4_000_000

_UPPER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ"
_made: list[str] = []


def shared_folder(spark: SparkSession) -> str:
    """The folder that driver and executors share.  Only a local master may do without one that is configured."""
    found = spark.conf.get("spark.checkpoint.dir", None)
    if not found and not spark.sparkContext.master.startswith("local"):
        raise RuntimeError("spark.checkpoint.dir must name a folder that driver and executors share")
    return found or f"{tempfile.gettempdir()}/skcover-shared"


def cut(df: DataFrame, label: str) -> DataFrame:
    """Write ``df`` as a table in the shared folder and read it back.

    Ends the lineage there: a lost executor costs the tasks that read the table, not the work
    that made it.  ``release`` removes the tables of this process.
    """
    path = f"{shared_folder(df.sparkSession)}/skcover/{label}-{uuid.uuid4().hex}"
    df.write.option("compression", "zstd").parquet(path)
    _made.append(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def drop(spark: SparkSession, df: DataFrame) -> None:
    """Remove a table made by ``cut`` that nothing reads any more."""
    for path in list(_made):
        if any(path.rsplit("/", 1)[1] in f for f in df.inputFiles()[:1]):
            _remove(spark, path)


def release(spark: SparkSession) -> None:
    """Remove every table that ``cut`` made in this process."""
    for path in list(_made):
        _remove(spark, path)


def _remove(spark: SparkSession, path: str) -> None:
    jvm = spark._jvm
    place = jvm.org.apache.hadoop.fs.Path(path)
    place.getFileSystem(spark._jsc.hadoopConfiguration()).delete(place, True)
    _made.remove(path)


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def parts(spark: SparkSession) -> int:
    """How many parts keyed work is dealt into: what the session sets for its shuffles."""
    return int(spark.conf.get("spark.sql.shuffle.partitions"))


def id_crc(col: str | Column = "doc_id") -> Column:
    """crc32 of an id written as text; a null id counts as the empty text."""
    col = F.col(col) if isinstance(col, str) else col
    return F.crc32(F.coalesce(col.cast("string"), F.lit("")).cast("binary"))


def ascii_lower(col: str | Column) -> Column:
    """Lower-case A-Z only.  Texts of single-byte characters take the short way."""
    col = F.col(col) if isinstance(col, str) else col
    return F.when(F.octet_length(col) == F.char_length(col), F.lower(col)).otherwise(F.translate(col, _UPPER, _UPPER.lower()))


def trim() -> None:
    """Give freed memory of this Python process back to the system; what freed arrays leave behind would
    otherwise stay with a worker for all its tasks."""
    pa.default_memory_pool().release_unused()
    try:
        ctypes.CDLL("libc.so.6").malloc_trim(0)
    except (OSError, AttributeError):  # another C library has no such call
        pass


def words_of(text: str | None) -> list[bytes]:
    """Lower-cased (A-Z only) words of a text, as bytes."""
    return text.encode("utf-8", "surrogatepass").lower().split() if text else []


def numbering() -> defaultdict:
    """A dict that numbers its keys from 0 as they are first looked up."""
    index: defaultdict = defaultdict()
    index.default_factory = index.__len__
    return index


def slices(batches: Iterable[pa.RecordBatch], text: str = "text", limit: int = SLICE_CHARS) -> Iterator[pa.RecordBatch]:
    """Cut batches so that each piece has about ``limit`` bytes of text, or one longer row.  Memory that the work
    on a piece freed goes back to the system before the next one."""
    for batch in batches:
        if not batch.num_rows:
            continue
        sizes = pa.compute.binary_length(batch.column(text)).to_pylist()
        start, held = 0, 0
        for i, n in enumerate(sizes):
            if held and held + (n or 0) > limit:
                yield batch.slice(start, i - start)
                trim()
                start, held = i, 0
            held += n or 0
        yield batch.slice(start)
        if held > limit // 4:
            trim()


import pyarrow.compute  # noqa: E402,F401  (pa.compute is used above)
