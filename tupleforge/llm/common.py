"""Shared pieces of the corpus operators: tables, shared storage, and vectorised word hashing.

Everything here reads through Spark's readers only, and writes only to the folder that the cluster shares.
"""

from __future__ import annotations

import contextlib
import ctypes
import tempfile
import uuid
from collections.abc import Iterator

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

#: Fixed value: a word is a run of anything but ASCII white space.
WORD_PATTERN = r"[^\x20\x09-\x0D]+"
#: Fixed value: the ASCII white space characters that separate words.
WHITE_SPACE = " \t\n\x0b\x0c\r"


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """One of the given tables, by any path that Spark can read."""
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_folder(spark: SparkSession) -> str:
    """The folder that driver and executors share; a machine-local one only for local masters (tests)."""
    folder = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getConf().get("spark.checkpoint.dir", None)
    if folder:
        return folder.rstrip("/")
    if not spark.sparkContext.master.startswith("local"):
        raise ValueError("spark.checkpoint.dir must name a folder that all executors share")
    folder = "file://" + tempfile.mkdtemp(prefix="shared-tables-")
    spark.conf.set("spark.checkpoint.dir", folder)
    return folder


def keep_table(df: DataFrame) -> DataFrame:
    """Write a frame to the shared folder and read it back: lineage ends there, and lost executors cost no recomputation."""
    path = f"{shared_folder(df.sparkSession)}/{uuid.uuid4().hex}"
    df.write.option("compression", "zstd").parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


# --- word hashing over a batch of texts --------------------------------------------------------------------------

_MULT = np.uint64(0x9E3779B97F4A7C15)
_BASE = 0xD1342543DE82EF95  # odd, so that it has an inverse modulo 2**64
_BASE_INV = pow(_BASE, -1, 1 << 64)
_BASE2 = 0xDA942042E4DD58B5
_BASE2_INV = pow(_BASE2, -1, 1 << 64)
_POWERS: dict[int, np.ndarray] = {}


def mix64(x: np.ndarray) -> np.ndarray:
    """A bijective scrambling of 64-bit values."""
    x = x ^ (x >> np.uint64(30))
    x = x * np.uint64(0xBF58476D1CE4E5B9)
    x = x ^ (x >> np.uint64(27))
    x = x * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


_BYTE_CODE = mix64(np.arange(1, 257, dtype=np.uint64) * _MULT)
_LOWER = np.arange(256, dtype=np.uint8)
_LOWER[65:91] += 32
_IS_SPACE = np.zeros(256, dtype=bool)
_IS_SPACE[[32, 9, 10, 11, 12, 13]] = True


def _powers(base: int, n: int) -> np.ndarray:
    have = _POWERS.get(base)
    if have is None or len(have) < n:
        size = 1 << max(16, (n - 1).bit_length())
        out = np.empty(size, dtype=np.uint64)
        out[0] = 1
        done = 1
        while done < size:
            step = np.uint64(pow(base, done, 1 << 64))
            out[done : 2 * done] = out[:done] * step
            done *= 2
        _POWERS[base] = have = out
    return have


def run_hashes(values: np.ndarray, length: int, base: int = _BASE2, inverse: int = _BASE2_INV) -> np.ndarray:
    """The hash of values[i : i + length] for each i that has so many after it; equal runs have equal hashes."""
    n = len(values)
    if n < length:
        return np.empty(0, dtype=np.uint64)
    total = np.zeros(n + 1, dtype=np.uint64)
    np.cumsum(values * _powers(base, n)[:n], out=total[1:])
    return mix64((total[length:] - total[:-length]) * _powers(inverse, n)[: n - length + 1])


def span_hashes(values: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
    """The hash of values[start : end] for each pair of bounds."""
    n = len(values)
    total = np.zeros(n + 1, dtype=np.uint64)
    np.cumsum(values * _powers(_BASE2, n)[:n], out=total[1:])
    return mix64((total[ends] - total[starts]) * _powers(_BASE2_INV, n + 1)[starts] + (ends - starts).astype(np.uint64) * _MULT)


#: Bytes that words are hashed from at once.
SLICE = 1 << 18


class WordBatch:
    """The words of several texts, hashed together: `hashes`, byte bounds, and for each text its range of words.

    Sums over bytes are kept at the bounds of words only, slice by slice, so a long text takes memory for its words, not for eight times its bytes.
    """

    def __init__(self, texts: list[str | None], lower: bool = False):
        parts = [b"" if t is None else t.encode("utf-8", "surrogatepass") for t in texts]
        lengths = np.fromiter((len(p) + 1 for p in parts), dtype=np.int64, count=len(parts))
        self.buffer = b" ".join(parts) + b" "
        del parts
        starts, ends, raw = [], [], []
        open_at = open_sum = open_back = carry = np.uint64(0)
        was_space = True
        with np.errstate(over="ignore"):
            for lo in range(0, len(self.buffer), SLICE):
                data = np.frombuffer(self.buffer, dtype=np.uint8, count=min(SLICE, len(self.buffer) - lo), offset=lo)
                data = _LOWER[data] if lower else data
                space = _IS_SPACE[data]
                edge = np.flatnonzero(np.diff(np.concatenate(([was_space], space)).view(np.int8)))
                begins, finishes = (edge[0::2], edge[1::2]) if was_space else (edge[1::2], edge[0::2])
                shift, unshift = np.uint64(pow(_BASE, lo, 1 << 64)), np.uint64(pow(_BASE_INV, lo, 1 << 64))
                total = np.empty(len(data) + 1, dtype=np.uint64)
                total[0] = 0
                np.cumsum(_BYTE_CODE[data] * _powers(_BASE, len(data))[: len(data)], out=total[1:])
                total = total * shift + carry
                # A word that the slice before left open comes first among those that end here.
                at, sums, back = begins + lo, total[begins], _powers(_BASE_INV, len(data))[begins] * unshift
                if not was_space:
                    at, sums, back = np.concatenate(([np.int64(open_at)], at)), np.concatenate(([open_sum], sums)), np.concatenate(([open_back], back))
                done = len(finishes)
                starts.append(at[:done])
                ends.append(finishes + lo)
                raw.append((total[finishes] - sums[:done]) * back[:done])
                carry, was_space = total[-1], bool(space[-1])
                if not was_space:
                    open_at, open_sum, open_back = at[-1], sums[-1], back[-1]
        self.starts, self.ends = np.concatenate(starts), np.concatenate(ends)
        self.first = np.searchsorted(self.starts, np.concatenate(([0], np.cumsum(lengths))))  # of each text; one more at the end
        self.hashes = mix64(np.concatenate(raw) + (self.ends - self.starts).astype(np.uint64) * _MULT)


#: Rows of a batch that goes to Python, and characters that the kernels work on at once (a longer text stands alone).
BATCH_ROWS, BATCH_CHARS = 1_000, 700_000


def in_batches(df: DataFrame) -> DataFrame:
    """The same frame, with the session told to hand rows to Python in batches that fit small executors."""
    key = "spark.sql.execution.arrow.maxRecordsPerBatch"
    if int(df.sparkSession.conf.get(key, "10000")) > BATCH_ROWS:
        df.sparkSession.conf.set(key, str(BATCH_ROWS))
    return df


def give_back() -> None:
    """Return freed memory to the system: workers outlive their tasks, and the C library would keep it."""
    with contextlib.suppress(OSError, AttributeError):
        ctypes.CDLL("libc.so.6").malloc_trim(0)


def text_batches(batches: Iterator, most_bytes: int = BATCH_CHARS) -> Iterator:
    """Cut pandas batches with a `text` column into runs of rows of bounded total size; a long text stands alone."""
    try:
        yield from _cut(batches, most_bytes)
    finally:
        give_back()


def _cut(batches: Iterator, most_bytes: int) -> Iterator:
    for frame in batches:
        start, size = 0, 0
        lengths = [len(t) if isinstance(t, str) else 0 for t in frame["text"]]
        for i, n in enumerate(lengths):
            if i > start and size + n > most_bytes:
                yield frame.iloc[start:i]
                start, size = i, 0
            size += n
        if start < len(lengths):
            yield frame.iloc[start:]


def none_texts(values) -> list[str | None]:
    """Texts of a pandas column with every kind of missing value as None."""
    return [t if isinstance(t, str) else None for t in values]
