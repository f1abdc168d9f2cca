"""What the text operators share: readers, word splitting, scratch tables, Arrow kernels."""

from __future__ import annotations

import uuid
from collections.abc import Callable, Iterable, Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
import xxhash
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: Fixed value: what separates words, as a Java pattern.
BLANKS = r"[\x20\x09-\x0D]+"
#: Fixed value: one word, as an RE2 or Java pattern.
WORD = r"[^\x20\x09-\x0D]+"


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def words_of(text: Column) -> Column:
    """The words of a text, as an array; null and blank texts have none."""
    return F.array_remove(F.split(F.coalesce(text, F.lit("")), BLANKS), "")


def let(value: Column, body: Callable[[Column], Column]) -> Column:
    """body(value) with value evaluated once a row, however often the body names it.

    Plain columns of an earlier projection don't give that inside lambdas, since the optimizer
    may put their definition in place of their name.
    """
    return F.transform(F.array(value), body)[0]


def scratch_root(spark: SparkSession) -> str:
    """A folder that all executors share: the session's checkpoint folder; one is set only where none is."""
    context = spark.sparkContext
    there = context.getCheckpointDir() or spark.conf.get("spark.checkpoint.dir", None)
    if not there:
        there = f"{spark.conf.get('spark.sql.warehouse.dir').rstrip('/')}/kgraph-scratch"  # the warehouse is shared as well
        context.setCheckpointDir(there)
        there = context.getCheckpointDir()
    return there


def keep(df: DataFrame, label: str = "step") -> DataFrame:
    """Writes df to the shared folder and reads it again: lineage ends there and lost executors cost nothing."""
    path = f"{scratch_root(df.sparkSession)}/{label}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    again = df.sparkSession.read.schema(df.schema).parquet(path)
    again._kept_at = path
    return again


def forget(*tables: DataFrame) -> None:
    """Deletes what keep() wrote, once nothing reads it any more."""
    for df in tables:
        path = getattr(df, "_kept_at", None)
        if path:
            context = df.sparkSession.sparkContext
            at = context._jvm.org.apache.hadoop.fs.Path(path)
            at.getFileSystem(context._jsc.hadoopConfiguration()).delete(at, True)


def unused(taken: Iterable[str], name: str) -> str:
    """A column name like `name` that is not among those taken, in any letter case."""
    low = {t.lower() for t in taken}
    while name.lower() in low:
        name += "_"
    return name


class Ids(dict):
    """word (bytes) -> 64-bit hash; forgets everything when it holds `most` words, so memory is bounded."""

    def __init__(self, of: Callable[[bytes], int] | None = None, most: int = 200_000):
        super().__init__()
        self.of, self.most = of or xxhash.xxh64_intdigest, most

    def __missing__(self, word: bytes) -> int:
        if len(self) >= self.most:
            self.clear()
        self[word] = value = self.of(word)
        return value

    def array(self, words: list[bytes]) -> np.ndarray:
        return np.fromiter(map(self.__getitem__, words), dtype=np.uint64, count=len(words))


def mixed(x: np.ndarray) -> np.ndarray:
    """A finalizer that spreads 64-bit keys (uint64 arithmetic wraps)."""
    x = x ^ (x >> np.uint64(33))
    x = x * np.uint64(0xFF51AFD7ED558CCD)
    x = x ^ (x >> np.uint64(33))
    x = x * np.uint64(0xC4CEB9FE1A85EC53)
    return x ^ (x >> np.uint64(33))


#: Odd multipliers for the words of a window, any fixed odd numbers do.
STEPS = [np.uint64(0x9E3779B97F4A7C15), np.uint64(0xD6E8FEB86659FD93)]


def windows(ids: np.ndarray, width: int) -> np.ndarray:
    """A 64-bit hash of each run of `width` ids; fewer ids: none."""
    n = len(ids) - width + 1
    if n <= 0:
        return np.empty(0, np.uint64)
    h = ids[:n].copy()
    for k in range(1, width):
        h = h * STEPS[0] + ids[k : k + n]
    return mixed(h)


def slices(batch: pa.RecordBatch, column: str = "text", most: int = 4 << 20) -> Iterator[pa.RecordBatch]:
    """Runs of rows whose texts together have about `most` bytes; a longer text is one by itself."""
    size = pc.fill_null(pc.binary_length(batch.column(column)), 0).to_numpy(zero_copy_only=False).astype(np.int64)
    of = (np.cumsum(size) - size) // most
    cuts = [0, *(np.flatnonzero(np.diff(of)) + 1).tolist(), batch.num_rows]
    for a, b in zip(cuts, cuts[1:]):
        if b > a:
            yield batch.slice(a, b - a)


def by_batches(df: DataFrame, schema: str, make: Callable[[], Callable[[pa.RecordBatch], pa.Table | pa.RecordBatch | None]], sliced: str | None = None) -> DataFrame:
    """mapInArrow with a kernel that `make` builds once a task; a batch gives a table, a batch or nothing. sliced: a column of texts, whose length bounds what the kernel gets at once."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        kernel = make()
        for batch in (part for whole in batches for part in (slices(whole, sliced) if sliced else (whole,))):
            if batch.num_rows:
                out = kernel(batch)
                if isinstance(out, pa.RecordBatch):
                    yield out
                elif out is not None:
                    yield from out.to_batches()

    return df.mapInArrow(run, schema)


def texts(batch: pa.RecordBatch, column: str = "text") -> list[bytes]:
    """A column's texts as UTF-8 bytes, null as empty."""
    return [x or b"" for x in batch.column(column).cast(pa.large_binary()).to_pylist()]


def offsets(counts: list[int] | np.ndarray) -> np.ndarray:
    return np.concatenate(([0], np.cumsum(counts))).astype(np.int32)
