"""Helpers shared by the training-data operators."""

from __future__ import annotations

import contextlib
import ctypes
import tempfile
import uuid

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

U64 = np.uint64
#: Odd multiplier of the polynomial hashes; fixed value.
POLY = U64(0x9E3779B97F4A7C15)

_OWN_FOLDER: list[str] = []


def shared_dir(spark: SparkSession) -> str:
    """Folder that driver and executors share: ``spark.checkpoint.dir``; a temporary one of our own where it is unset (tests)."""
    named = spark.conf.get("spark.checkpoint.dir", None)
    if named:
        return named.rstrip("/")
    if not _OWN_FOLDER:
        _OWN_FOLDER.append(tempfile.mkdtemp(prefix="shared-"))
    return "file://" + _OWN_FOLDER[0]


def table_path(spark: SparkSession, name: str) -> str:
    return f"{shared_dir(spark)}/{name}-{uuid.uuid4().hex}"


def written(df: DataFrame, name: str) -> DataFrame:
    """Write ``df`` as Parquet into the shared folder and read it again: the lineage ends there, and a lost executor costs nothing that was written."""
    spark = df.sparkSession
    path = table_path(spark, name)
    df.write.parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def discard(*tables: DataFrame) -> None:
    """Delete tables made by :func:`written` that nothing reads any more."""
    for table in tables:
        spark = table.sparkSession
        for folder in {f.rsplit("/", 1)[0] for f in table.inputFiles()}:
            path = spark._jvm.org.apache.hadoop.fs.Path(folder)
            path.getFileSystem(spark._jsc.hadoopConfiguration()).delete(path, True)


def read_table(spark: SparkSession, sf_dir: str, name: str, *columns: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet").select(*columns)


def free_name(columns, name: str) -> str:
    """``name``, lengthened until no column has it."""
    taken = {c.lower() for c in columns}
    while name in taken:
        name += "_"
    return name


def ascii_lower(column):
    """Lower-case A-Z only, whatever the locale."""
    return F.translate(column, "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")


def mix64(x: np.ndarray) -> np.ndarray:
    """Bijective finaliser of 64-bit values (xor-shift and multiply)."""
    x = x ^ (x >> U64(30))
    x = x * U64(0xBF58476D1CE4E5B9)
    x = x ^ (x >> U64(27))
    x = x * U64(0x94D049BB133111EB)
    return x ^ (x >> U64(31))


_POWERS = [np.ones(1, U64), np.ones(1, U64)]


def powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    """The first ``n`` powers of POLY and of its inverse modulo 2**64."""
    if len(_POWERS[0]) < n:
        inverse = U64(pow(int(POLY), -1, 1 << 64))
        size = max(n, 2 * len(_POWERS[0]))
        for k, base in enumerate((POLY, inverse)):
            steps = np.full(size, base, U64)
            steps[0] = 1
            _POWERS[k] = np.multiply.accumulate(steps)
    return _POWERS[0][:n], _POWERS[1][:n]


def release() -> None:
    """At the end of a task a reused worker gives its caches and free memory back to the system."""
    _POWERS[:] = [np.ones(1, U64), np.ones(1, U64)]
    pa.default_memory_pool().release_unused()
    with contextlib.suppress(OSError, AttributeError):
        ctypes.CDLL(None).malloc_trim(0)


def releasing(run):
    """``run`` for ``mapInArrow``, with :func:`release` at its end."""

    def wrapped(batches):
        yield from run(batches)
        release()

    return wrapped


#: Hashes are summed over stretches of so many symbols, so their tables stay small whatever the length of a text.
STRETCH = 1 << 20


def word_hashes(data: np.ndarray, inside: np.ndarray) -> np.ndarray:
    """64-bit hashes of the maximal runs of the bytes that are ``inside``, in order."""
    edges = np.diff(np.concatenate([[False], inside, [False]]).astype(np.int8))
    starts, ends = np.flatnonzero(edges == 1), np.flatnonzero(edges == -1)
    out, k = [np.zeros(0, U64)], 0
    while k < len(starts):
        base = starts[k]
        j = max(k + 1, int(np.searchsorted(ends, base + STRETCH, "right")))
        part, first, last = data[base : ends[j - 1]], starts[k:j] - base, ends[k:j] - base
        up, down = powers(len(part) + 1)
        total = np.zeros(len(part) + 1, U64)
        np.cumsum((part.astype(U64) + U64(1)) * up[: len(part)], out=total[1:])
        out.append(mix64((total[last] - total[first]) * down[first]))
        k = j
    return np.concatenate(out)


def window_hashes(symbols: np.ndarray, width: int) -> np.ndarray:
    """64-bit hash of every ``width``-long window of an integer sequence (wrap-around polynomial, then mixed)."""
    n = len(symbols)
    if n < width:
        return np.zeros(0, U64)
    if n > STRETCH + width:
        return np.concatenate([window_hashes(symbols[k : k + STRETCH + width - 1], width) for k in range(0, n - width + 1, STRETCH)])
    up, down = powers(n + 1)
    total = np.zeros(n + 1, U64)
    np.cumsum((symbols.astype(U64) + U64(1)) * up[:n], out=total[1:])
    return mix64((total[width:] - total[:-width]) * down[: n - width + 1])
