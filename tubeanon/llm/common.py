"""Shared pieces of the training-data operators: durable intermediate tables and vectorised text hashing.

Text never becomes Python objects here: an Arrow string column is one UTF-8 buffer with offsets, and words, hashes and
shingles are computed over that buffer with numpy, in chunks of bounded size.
"""

from __future__ import annotations

import atexit
import ctypes
import shutil
import tempfile
import uuid
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession

CHUNK_BYTES = 1 << 20
try:
    _LIBC = ctypes.CDLL("libc.so.6")
    _LIBC.malloc_trim
except (OSError, AttributeError):  # another C library
    _LIBC = None
_MIX_1, _MIX_2 = np.uint64(0xBF58476D1CE4E5B9), np.uint64(0x94D049BB133111EB)
_rng = np.random.default_rng(20240101)
_BYTE = _rng.integers(1, 1 << 63, 256, dtype=np.uint64) * np.uint64(2) + np.uint64(1)
_PLACE = _rng.integers(1, 1 << 63, 4096, dtype=np.uint64) * np.uint64(2) + np.uint64(1)
_ORDER = _rng.integers(1, 1 << 63, 64, dtype=np.uint64) * np.uint64(2) + np.uint64(1)
_SPACE = np.zeros(256, dtype=bool)
_SPACE[[0x20, *range(0x09, 0x0E)]] = True
#: For comparisons that look past punctuation: every ASCII byte that is no letter or digit separates words.
PUNCTUATION = np.array([c < 128 and not chr(c).isalnum() for c in range(256)])
_LOWER = np.arange(256, dtype=np.uint8)
_LOWER[65:91] += 32


def shared_dir(spark: SparkSession) -> str:
    """The folder that all executors share: spark.checkpoint.dir. Only a local session may leave it unset, as in tests: it gets a
    temporary one."""
    conf = spark.sparkContext.getConf()
    found = conf.get("spark.checkpoint.dir", None) or spark.conf.get("spark.checkpoint.dir", None)
    if found:
        return found
    if not spark.sparkContext.master.startswith("local["):
        raise RuntimeError("set spark.checkpoint.dir to a folder that the driver and all executors share")
    if not hasattr(shared_dir, "own"):
        shared_dir.own = tempfile.mkdtemp(prefix="shared-tables-")
        atexit.register(shutil.rmtree, shared_dir.own, True)
    return f"file://{shared_dir.own}"


def materialise(df: DataFrame, name: str) -> DataFrame:
    """Writes df as Parquet to the shared folder and reads it back: lineage is cut, and a lost executor costs no rework."""
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/{name}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def free_name(df: DataFrame, name: str) -> str:
    """A column name that df doesn't have yet."""
    taken = {c.lower() for c in df.columns}
    while name.lower() in taken:
        name += "_"
    return name


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def strings(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """UTF-8 bytes and the n+1 offsets of an Arrow string column; null counts as empty."""
    column = column.cast(pa.large_string())
    if column.null_count:
        column = column.fill_null("")
    _, offsets, data = column.buffers()
    at = np.frombuffer(offsets, dtype=np.int64)[column.offset : column.offset + len(column) + 1]
    return (np.frombuffer(data, dtype=np.uint8) if data is not None and data.size else np.zeros(0, np.uint8)), at


def release() -> None:
    """Gives freed memory back to the system: a worker that lives through many stages else keeps its largest batch."""
    pa.default_memory_pool().release_unused()
    if _LIBC is not None:
        _LIBC.malloc_trim(0)


def chunks(column: pa.Array, most: int = CHUNK_BYTES) -> Iterator[tuple[int, int, np.ndarray, np.ndarray]]:
    """(first row, end row, bytes, offsets within them), of at most `most` bytes unless one text alone is longer."""
    data, at = strings(column)
    lo, n = 0, len(column)
    while lo < n:
        hi = max(lo + 1, int(np.searchsorted(at, at[lo] + most, side="right")) - 1)
        hi = min(hi, n)
        yield lo, hi, data[at[lo] : at[hi]], at[lo : hi + 1] - at[lo]
        lo = hi
    release()


def mix(h: np.ndarray) -> np.ndarray:
    h = h ^ (h >> np.uint64(30))
    h = h * _MIX_1
    h = h ^ (h >> np.uint64(27))
    h = h * _MIX_2
    return h ^ (h >> np.uint64(31))


class Words:
    """Words (runs of bytes other than white space) of the texts of a chunk: byte spans, bounds of each text's words, hashes."""

    def __init__(self, buf: np.ndarray, offsets: np.ndarray, lower: bool, between: np.ndarray = _SPACE):
        space = between[buf]
        inside = ~space
        full = offsets[:-1][np.diff(offsets) > 0]
        edge = np.ones(buf.size, dtype=bool)
        edge[1:] = space[:-1]
        edge[full] = True
        self.starts = np.flatnonzero(inside & edge)
        edge = np.ones(buf.size, dtype=bool)
        edge[:-1] = space[1:]
        edge[full[1:] - 1] = True
        self.ends = np.flatnonzero(inside & edge) + 1
        self.bounds = np.searchsorted(self.starts, offsets)
        self.buf = buf
        letters = buf[inside]
        self.hashes = span_hashes(_LOWER[letters] if lower else letters, self.ends - self.starts)

    def doc_of(self) -> np.ndarray:
        return np.repeat(np.arange(self.bounds.size - 1), np.diff(self.bounds))


def span_hashes(letters: np.ndarray, lengths: np.ndarray) -> np.ndarray:
    """64-bit hashes of consecutive byte spans: a sum of products of random byte and place values, mixed with the length."""
    if not lengths.size:
        return np.zeros(0, np.uint64)
    first = np.cumsum(lengths) - lengths
    place = np.arange(letters.size, dtype=np.int64) - np.repeat(first, lengths)
    value = _BYTE[letters] * _PLACE[place & 4095]
    if lengths.max() > 4096:
        value = value * (_PLACE[(place >> 12) & 4095] | np.uint64(1))
    return mix(np.add.reduceat(value, first) ^ (lengths.astype(np.uint64) * _MIX_1))


def shingles(words: Words, k: int) -> tuple[np.ndarray, np.ndarray]:
    """Hashes and texts of all runs of k words; a text of fewer words gives its whole sequence as one, an empty text none."""
    h, b = words.hashes, words.bounds
    n = np.diff(b)
    doc = words.doc_of()
    runs = max(h.size - k + 1, 0)
    value = np.zeros(runs, np.uint64)
    for j in range(k):
        value += h[j : j + runs] * _ORDER[j]
    starts = np.flatnonzero(np.arange(runs) + k <= b[1:][doc[:runs]])
    value, of = mix(value[starts]), doc[starts]
    short = np.flatnonzero((n > 0) & (n < k))
    if short.size:
        whole = np.array([np.sum(h[b[d] : b[d + 1]] * _ORDER[: n[d]], dtype=np.uint64) ^ np.uint64(n[d]) for d in short], np.uint64)
        at = np.searchsorted(of, short)
        value, of = np.insert(value, at, mix(whole)), np.insert(of, at, short)
    return value, of


def run_hashes(h: np.ndarray, k: int) -> np.ndarray:
    """Hash of every run of k values of h, by doubling (log k passes); runs ignore text bounds, which the caller masks."""
    if h.size < k:
        return np.zeros(0, np.uint64)
    out, width, level, power = None, 0, h, 1
    while True:
        if k & power:
            if out is None:
                out, width = level, power
            else:
                n = h.size - width - power + 1
                out, width = mix(out[:n] * _ORDER[1] + level[width : width + n] * _ORDER[2]), width + power
        power *= 2
        if power > k:
            return out[: h.size - k + 1]
        level = mix(level[: level.size - power // 2] * _ORDER[3] + level[power // 2 :] * _ORDER[4])


def distinct_by(doc: np.ndarray, value: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Distinct (doc, value), sorted by both."""
    order = np.lexsort((value, doc))
    doc, value = doc[order], value[order]
    keep = np.ones(doc.size, dtype=bool)
    keep[1:] = (doc[1:] != doc[:-1]) | (value[1:] != value[:-1])
    return doc[keep], value[keep]
