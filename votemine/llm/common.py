"""Pieces shared by the text operators."""

from __future__ import annotations

import numpy as np
from pyspark.sql import Column, SparkSession
from pyspark.sql import functions as F

from votemine.session import cut, ensure_checkpoint_dir, table  # noqa: F401

#: ASCII white space that separates words, and the letters that are folded.
WORD_RE = "[^\\x20\\x09-\\x0D]+"
UPPER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ"
LOWER = "abcdefghijklmnopqrstuvwxyz"


def text_batches(spark: SparkSession) -> None:
    """Smaller batches for tables whose rows are whole documents.

    Spark's defaults (10000 rows an Arrow batch, 4096 rows a Parquet batch) would hold hundreds of MB of long texts
    a task. Both are run-time settings; a session that has its own values keeps them.
    """
    for name, default, ours in (("spark.sql.execution.arrow.maxRecordsPerBatch", "10000", "500"), ("spark.sql.parquet.columnarReaderBatchSize", "4096", "256")):
        if spark.conf.get(name) == default:
            spark.conf.set(name, ours)


def give_back() -> None:
    """Return freed memory to the system: Python workers live on between tasks, and what they once held would count with them."""
    import ctypes

    import pyarrow as pa

    pa.default_memory_pool().release_unused()
    trim = getattr(ctypes.CDLL(None), "malloc_trim", None)
    if trim is not None:
        trim(0)


def ascii_lower(col: Column) -> Column:
    """Lower-case A-Z alone; every other code point stays."""
    return F.translate(col, UPPER, LOWER)


def word_count(col: Column) -> Column:
    """Number of ASCII-space-separated words, 0 for null."""
    return F.coalesce(F.regexp_count(col, F.lit(WORD_RE)), F.lit(0)).cast("long")


def mix64(x: np.ndarray) -> np.ndarray:
    """Bijective 64-bit finaliser, so that low and high bits of a hash are equally good."""
    x = x.astype(np.uint64, copy=True)
    x ^= x >> np.uint64(30)
    x *= np.uint64(0xBF58476D1CE4E5B9)
    x ^= x >> np.uint64(27)
    x *= np.uint64(0x94D049BB133111EB)
    x ^= x >> np.uint64(31)
    return x


#: An odd multiplier and its inverse modulo 2**64.
_BASE = 0x9E3779B97F4A7C15
_BASE_INVERSE = pow(_BASE, -1, 1 << 64)


class Rolling:
    """Hashes of all k-word windows of a sequence from one running sum modulo 2**64."""

    def __init__(self) -> None:
        self._up = np.ones(1, dtype=np.uint64)
        self._down = np.ones(1, dtype=np.uint64)

    def _grow(self, n: int) -> None:
        if len(self._up) < n:
            n = max(n, 2 * len(self._up))
            with np.errstate(over="ignore"):
                self._up = np.cumprod(np.r_[np.uint64(1), np.full(n - 1, _BASE, dtype=np.uint64)], dtype=np.uint64)
                self._down = np.cumprod(np.r_[np.uint64(1), np.full(n - 1, _BASE_INVERSE, dtype=np.uint64)], dtype=np.uint64)

    def sums(self, h: np.ndarray) -> np.ndarray:
        self._grow(len(h) + 1)
        out = np.zeros(len(h) + 1, dtype=np.uint64)
        np.cumsum(h * self._up[: len(h)], dtype=np.uint64, out=out[1:])
        return out

    def windows(self, sums: np.ndarray, k: int) -> np.ndarray:
        """Hash of [i, i+k) for each i; empty if the sequence is shorter than k."""
        n = len(sums) - k
        if n <= 0:
            return np.zeros(0, dtype=np.uint64)
        return mix64((sums[k:] - sums[:-k]) * self._down[:n])

    def spans(self, sums: np.ndarray, lo: np.ndarray, hi: np.ndarray) -> np.ndarray:
        """Hash of [lo, hi) for pairs of bounds."""
        return mix64((sums[hi] - sums[lo]) * self._down[lo] + (hi - lo).astype(np.uint64))


def _byte_codes(fold: bool) -> np.ndarray:
    """A number for every byte; with `fold`, A-Z have those of a-z."""
    codes = mix64(np.arange(1, 257, dtype=np.uint64))
    if fold:
        codes[[ord(c) for c in UPPER]] = codes[[ord(c) for c in LOWER]]
    return codes


_SPACES = np.isin(np.arange(256), [0x20, *range(0x09, 0x0E)])
_CODES = {fold: _byte_codes(fold) for fold in (False, True)}


def word_hashes(texts: list[str], roll: Rolling, fold: bool = False) -> tuple[np.ndarray, np.ndarray]:
    """64-bit hashes of the ASCII-space-separated words of all texts, and the first word of each text (and the end of the last)."""
    raw = [t.encode("utf-8", "surrogatepass") for t in texts]
    data = np.frombuffer(b" ".join([*raw, b""]), dtype=np.uint8)
    space = _SPACES[data]
    edge = np.diff(np.r_[True, space].astype(np.int8))
    start, stop = np.flatnonzero(edge == -1), np.flatnonzero(edge == 1)
    ends = np.cumsum([0, *(len(x) + 1 for x in raw)])
    return roll.spans(roll.sums(_CODES[fold][data]), start, stop), np.searchsorted(start, ends)
