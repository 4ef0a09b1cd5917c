"""What the text operators share: scratch tables, Arrow batches, word shingles."""

from __future__ import annotations

import ctypes
import gc
import os
import uuid
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

#: Rows in an Arrow batch at most, and about how many bytes of it are worked on at once; texts can be long.
BATCH_ROWS, BATCH_BYTES = 500, 8 << 20
#: Called at the end of each task: what a Python worker remembers from one row to the next.
FORGET: list[Callable[[], None]] = []


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share: the one that the session names, or else the warehouse, which all of them reach, too."""
    return spark.conf.get("spark.checkpoint.dir", None) or f"{spark.conf.get('spark.sql.warehouse.dir')}/scratch"


def materialise(df: DataFrame, name: str) -> DataFrame:
    """Cuts the lineage: writes ``df`` to the shared folder and reads it back."""
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/tables/{name}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def remove(df: DataFrame) -> None:
    """Deletes the files of a table that ``materialise`` made and nothing reads any more."""
    jvm, conf = df.sparkSession._jvm, df.sparkSession._jsc.hadoopConfiguration()
    for folder in {os.path.dirname(f) for f in df.inputFiles()}:
        path = jvm.org.apache.hadoop.fs.Path(folder)
        path.getFileSystem(conf).delete(path, True)


def tidy() -> None:
    """Gives back the memory of a task. Workers outlive their tasks, and what idle ones hold is missing elsewhere on their machine."""
    for forget in FORGET:
        forget()
    gc.collect()
    pa.default_memory_pool().release_unused()
    if trim := getattr(ctypes.CDLL(None), "malloc_trim", None):
        trim(0)


def map_rows(df: DataFrame, fn: Callable[[dict[str, list]], dict[str, list]], schema: str) -> DataFrame:
    """``fn`` gets the columns of a batch as lists and returns the columns of ``schema`` as lists or arrays."""
    spark = df.sparkSession
    if int(spark.conf.get("spark.sql.execution.arrow.maxRecordsPerBatch")) > BATCH_ROWS:
        spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", str(BATCH_ROWS))
    from pyspark.sql.pandas.types import to_arrow_schema
    from pyspark.sql.types import _parse_datatype_string

    arrow = to_arrow_schema(_parse_datatype_string(schema))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            rows = max(1, whole.num_rows * BATCH_BYTES // max(BATCH_BYTES, whole.nbytes))
            for batch in (whole.slice(i, rows) for i in range(0, whole.num_rows, rows)):
                out = fn({n: batch.column(i).to_pylist() for i, n in enumerate(batch.schema.names)})
                yield pa.RecordBatch.from_arrays([pa.array(out[f.name], type=f.type) for f in arrow], schema=arrow)
                del out
        tidy()

    return df.mapInArrow(run, schema)


def crc_part(column: str, parts: int):
    """crc32 of the id as text, modulo ``parts``."""
    return F.crc32(F.col(column).cast("string").cast("binary")) % parts


class WordHashes(dict):
    """64-bit hash of each word, remembered; emptied when it holds 150,000 words."""

    def __missing__(self, word: str) -> int:
        if len(self) >= 150_000:
            self.clear()
        h = self[word] = xxhash.xxh3_64_intdigest(word.encode("utf-8", "surrogatepass"))
        return h


_words = WordHashes()
FORGET.append(_words.clear)
_MIX = np.array([0x9E3779B97F4A7C15, 0xC2B2AE3D27D4EB4F, 0x165667B19E3779F9, 0x27D4EB2F165667C5, 0xD6E8FEB86659FD93, 0xFF51AFD7ED558CCD, 0xC4CEB9FE1A85EC53], dtype=np.uint64)


def finish(h: np.ndarray) -> np.ndarray:
    """Spreads the bits of 64-bit hashes."""
    h = (h ^ (h >> np.uint64(33))) * np.uint64(0xFF51AFD7ED558CCD)
    h = (h ^ (h >> np.uint64(29))) * np.uint64(0xC4CEB9FE1A85EC53)
    return h ^ (h >> np.uint64(32))


def word_hashes(text: str | None) -> np.ndarray:
    """Hash of each word in order. Words: lower case, cut at white space."""
    words = text.lower().split() if text else []
    return np.fromiter(map(_words.__getitem__, words), np.uint64, len(words))


def runs(h: np.ndarray, k: int) -> np.ndarray:
    """Distinct hashes of the runs of ``k`` words, sorted; none if there are fewer words."""
    if k < 1 or len(h) < k:
        return np.empty(0, np.uint64)
    out = np.zeros(len(h) - k + 1, np.uint64)
    with np.errstate(over="ignore"):
        for i in range(k):
            out = (out ^ h[i : i + len(out)]) * _MIX[i % 7]
            out ^= out >> np.uint64(31)
        out = finish(out + np.uint64(k))
    return np.unique(out)


def shingles(text: str | None, n: int = 5) -> np.ndarray:
    """Distinct hashes of the runs of ``n`` words, sorted.

    A text with fewer words, but one at least, has a single shingle of all its words; null and blank texts have none.
    """
    h = word_hashes(text)
    return runs(h, min(n, len(h)))
