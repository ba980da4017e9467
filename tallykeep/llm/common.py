"""What the text operators share: the shared folder, shipping code to executors, word hashing on whole Arrow batches."""

from __future__ import annotations

import ctypes
import gc
import sys
import tempfile
import uuid
from contextlib import contextmanager

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark import cloudpickle
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def ship(module: str) -> None:
    """Functions of the module travel to the executors by value, so they need no copy of this package."""
    cloudpickle.register_pickle_by_value(sys.modules[module])


ship(__name__)


def shared_dir(spark: SparkSession, tag: str) -> str:
    """A new folder under spark.checkpoint.dir; a temporary one only where that is unset on a local master, where all run on one machine."""
    base = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getConf().get("spark.checkpoint.dir")
    if not base:
        if not spark.sparkContext.master.startswith("local["):
            raise ValueError("spark.checkpoint.dir must name a folder that driver and executors share")
        own = getattr(spark, "_tallykeep_tmp", None)
        if own is None:
            own = spark._tallykeep_tmp = tempfile.mkdtemp(prefix="tallykeep-")
        base = f"file://{own}"
    return f"{base.rstrip('/')}/{tag}-{uuid.uuid4().hex}"


def cut(df: DataFrame, tag: str, files: int | None = None) -> DataFrame:
    """Write df to the shared folder and read it back: cuts lineage, survives the loss of executors.

    files: at most so many, for a table whose size is known; one task then works on several partitions of a shuffle,
    one after the other. Hadoop's local file system starts a process or more for each file that it creates.
    """
    spark = df.sparkSession
    path = shared_dir(spark, tag)
    (df if files is None else df.coalesce(max(1, files))).write.parquet(path)
    out = spark.read.schema(df.schema).parquet(path)
    out._tallykeep_path = path
    return out


def dropped(*tables: DataFrame) -> None:
    """Deletes what cut wrote for these, when all that was read from them is written itself."""
    for df in tables:
        hadoop_delete(df.sparkSession, df._tallykeep_path)


def freed(spark: SparkSession) -> None:
    """Lets Spark's cleaner delete the shuffle files of what is done: it does once the driver's JVM has collected what refers to them.

    Spark's event queue refers to the last query until another one ends, so a tiny one is run.
    """
    gc.collect()
    spark.range(1).collect()
    spark._jvm.System.gc()


def hadoop_delete(spark: SparkSession, path: str) -> None:
    jpath = spark._jvm.org.apache.hadoop.fs.Path(path)
    jpath.getFileSystem(spark._jsc.hadoopConfiguration()).delete(jpath, True)


def packed(docs: DataFrame) -> DataFrame:
    """docs with all columns in one, doc, so that no name can clash."""
    return docs.select(F.struct(*[docs[c] for c in docs.columns]).alias("doc"))


def without_ids(docs: DataFrame, ids: DataFrame, id_col: str) -> DataFrame:
    """The rows of docs whose id is not in ids(gone)."""
    return packed(docs).join(ids, F.col(f"doc.`{id_col}`").eqNullSafe(F.col("gone")), "left_anti").select("doc.*")


#: Bytes of text that a numpy pass works on at once; one longer text is taken whole.
CHUNK = 1 << 18
U = np.uint64
BYTE_MULT, WORD_MULT = U(0x9E3779B97F4A7C15), U(0xD6E8FEB86659FD93)


def process_cache(name: str, make):
    """One value for each Python process, kept between tasks."""
    store = sys.__dict__.setdefault("_tallykeep_cache", {})
    if name not in store:
        store[name] = make()
    return store[name]


def task_of(operator: str) -> None:
    """Frees what other operators left in this process."""
    store = sys.__dict__.setdefault("_tallykeep_cache", {})
    if store.get("operator") != operator:
        for name in [n for n in store if not n.startswith("powers")]:
            del store[name]
        store["operator"] = operator
        gc.collect()


def mixed(x: np.ndarray) -> np.ndarray:
    """Finalizer over 64 bits."""
    x = x ^ (x >> U(30))
    x = x * U(0xBF58476D1CE4E5B9)
    x ^= x >> U(27)
    x *= U(0x94D049BB133111EB)
    x ^= x >> U(31)
    return x


def byte_codes(fold_case: bool) -> np.ndarray:
    """A fixed 64-bit code for each byte; with fold_case A-Z have those of a-z."""
    codes = mixed(np.arange(1, 257, dtype=U) * BYTE_MULT)
    if fold_case:
        codes[65:91] = codes[97:123]
    return codes


def powers(mult: np.uint64, n: int) -> tuple[np.ndarray, np.ndarray]:
    """mult**i and its inverse modulo 2**64, for i below n."""

    def make():
        inverse = U(pow(int(mult), -1, 1 << 64))
        up, down = np.full(n, mult, U), np.full(n, inverse, U)
        up[0] = down[0] = U(1)
        return np.multiply.accumulate(up), np.multiply.accumulate(down)

    size = 1 << max(18, int(n - 1).bit_length())
    n = size
    up, down = process_cache(f"powers-{mult}-{size}", make)
    return up, down


#: [\x20\x09-\x0D] split words; every other byte is of a word.
SPACES = np.ones(256, bool)
SPACES[[32, 9, 10, 11, 12, 13]] = False


def pieces(column: pa.Array, limit: int = CHUNK):
    """(first row, texts as bytes) of runs of rows of about limit bytes."""
    sizes = pc.fill_null(pc.binary_length(column), 0).to_numpy(zero_copy_only=False).astype(np.int64) + 1
    first = size = 0
    for i, n in enumerate(sizes.tolist()):
        if size and size + n > limit:
            yield first, column.slice(first, i - first).cast(pa.binary()).to_pylist()
            first, size = i, 0
        size += n
    if first < len(column):
        yield first, column.slice(first).cast(pa.binary()).to_pylist()


def chunks(texts: list[bytes | None], limit: int = CHUNK):
    """(first, last) of runs of texts of about limit bytes."""
    first = size = 0
    for i, t in enumerate(texts):
        n = len(t) + 1 if t else 1
        if size and size + n > limit:
            yield first, i
            first, size = i, 0
        size += n
    if first < len(texts):
        yield first, len(texts)


#: Bytes of an Arrow batch that goes to Python, about, where small_batches holds.
BATCH_BYTES = 4 << 20


@contextmanager
def small_batches(spark: SparkSession):
    """Python tasks of what is written or collected inside get their rows in batches of about BATCH_BYTES, unless the session has a limit of its own.

    A task has two batches at a time in Python and one in the JVM; by Spark's default each holds up to 10,000 rows.
    """
    key = "spark.sql.execution.arrow.maxBytesPerBatch"
    if own := spark.conf.get(key, None) is None:
        spark.conf.set(key, str(BATCH_BYTES))
    try:
        yield
    finally:
        if own:
            spark.conf.unset(key)


def unheld(batches):
    """The batches; Arrow's pool gives back what it keeps of those before, which else adds up."""
    for batch in batches:
        yield batch
        del batch
        pa.default_memory_pool().release_unused()


def tidy(run):
    """run(batches) as a task that gives memory back to the system, Arrow's too, when it ends; an idle worker process would keep it."""

    def tidied(batches):
        yield from run(unheld(batches))
        gc.collect()
        pa.default_memory_pool().release_unused()
        try:
            ctypes.CDLL(None).malloc_trim(0)
        except (AttributeError, OSError):
            pass  # not glibc

    return tidied


def word_bounds(texts: list[bytes | None]) -> tuple[np.ndarray, np.ndarray, np.ndarray, bytes]:
    """(first word of each text with a last entry, start and end of each word in data, data: the texts with spaces between)."""
    data = b" ".join(t or b"" for t in texts) + b" "
    inside = SPACES[np.frombuffer(data, np.uint8)].view(np.int8)
    step = np.diff(inside, prepend=np.int8(0))
    starts, ends = np.flatnonzero(step == 1), np.flatnonzero(step == -1)
    lengths = np.fromiter((len(t) + 1 if t else 1 for t in texts), np.int64, len(texts))
    return np.searchsorted(starts, np.concatenate([[0], np.cumsum(lengths)])), starts, ends, data


def words_of(texts: list[bytes | None], fold_case: bool) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray, bytes]:
    """(hash of each word, first word of each text with a last entry, start and end of each word in data, data)."""
    firsts, starts, ends, data = word_bounds(texts)
    a = np.frombuffer(data, np.uint8)
    up, down = powers(BYTE_MULT, len(a))
    sums = np.zeros(len(a) + 1, U)
    np.cumsum(byte_codes(fold_case)[a] * up[: len(a)], out=sums[1:])
    hashes = mixed((sums[ends] - sums[starts]) * down[starts] + (ends - starts).astype(U))
    return hashes, firsts, starts, ends, data


def grams(hashes: np.ndarray, width: int) -> np.ndarray:
    """Hash of width consecutive words from each position; those that cross texts are to be left out by the caller."""
    n = len(hashes)
    if n < width:
        return np.zeros(0, U)
    up, down = powers(WORD_MULT, n + 1)
    sums = np.zeros(n + 1, U)
    np.cumsum(hashes * up[:n], out=sums[1:])
    at = np.arange(n - width + 1)
    return mixed((sums[at + width] - sums[at]) * down[at] + U(width))
