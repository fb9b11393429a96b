"""Arrow text columns as flat byte arrays, cut into blocks of bounded size; hashes and exact comparison of strings in them.

Null texts count as empty everywhere. A block holds at least one row, so one very long
text makes a block of its own; every other block stays under ``BLOCK_BYTES``.
"""

from __future__ import annotations

import hashlib
import uuid
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import SparkSession

from ..session import Scratch, drop_path, scratch_dir, ship  # noqa: F401  the operators take them from here

BLOCK_BYTES, BLOCK_ROWS = 512 << 10, 1 << 15


def saved(spark: SparkSession, df, name: str):
    """Write ``df`` as Parquet into the shared folder and read it back: lineage ends, and a lost executor loses nothing."""
    path = f"{scratch_dir(spark)}/{name}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    return spark.read.schema(df.schema).parquet(path), path


def flat_bytes(arr: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """(bytes, row offsets) of a string or binary array."""
    if isinstance(arr, pa.ChunkedArray):
        arr = arr.combine_chunks()
    if pa.types.is_string_view(arr.type) or pa.types.is_binary_view(arr.type):
        arr = arr.cast(pa.large_binary())
    if arr.null_count:
        arr = pc.fill_null(arr, b"" if "binary" in str(arr.type) else "")
    if not len(arr):
        return np.zeros(0, np.uint8), np.zeros(1, np.int64)
    wide = pa.types.is_large_string(arr.type) or pa.types.is_large_binary(arr.type)
    _, off, data = arr.buffers()
    offs = np.frombuffer(off, np.int64 if wide else np.int32)[arr.offset : arr.offset + len(arr) + 1].astype(np.int64)
    raw = np.frombuffer(data, np.uint8) if data is not None and data.size else np.zeros(0, np.uint8)
    return raw[offs[0] : offs[-1]], offs - offs[0]


def blocks(batches, column: str = "text", limit: int = BLOCK_BYTES) -> Iterator[tuple[pa.RecordBatch, np.ndarray, np.ndarray]]:
    """Slices of the record batches with the flat bytes of one column."""
    for batch in batches:
        if not batch.num_rows:
            continue
        data, offs = flat_bytes(batch.column(batch.schema.get_field_index(column)))
        at = 0
        while at < batch.num_rows:
            to = min(max(at + 1, int(np.searchsorted(offs, offs[at] + limit, "right")) - 1), at + BLOCK_ROWS)
            yield batch.slice(at, to - at), data[offs[at] : offs[to]], offs[at : to + 1] - offs[at]
            at = to


def mix(x: np.ndarray) -> np.ndarray:
    """Scramble 64-bit words in place of a copy: two xor-shift-multiply steps."""
    x = x ^ (x >> np.uint64(31))
    x *= np.uint64(0x9E3779B97F4A7C15)
    x ^= x >> np.uint64(29)
    x *= np.uint64(0xD6E8FEB86659FD93)
    x ^= x >> np.uint64(32)
    return x


class Rolling:
    """Polynomial hashes modulo 2**64 of any substring, from prefix sums; a random table stands for the byte values.

    Equal bytes have equal hashes; unequal ones may meet (Thue-Morse strings do, whatever the base), so they choose
    where to look and never say that two strings are the same.
    """

    def __init__(self, seed: int):
        rng = np.random.default_rng(seed)
        self.table = rng.integers(0, 1 << 63, 256, dtype=np.uint64) * np.uint64(2) + np.uint64(1)
        self.base = np.uint64(int(rng.integers(1 << 40, 1 << 60)) * 8 + 5)
        self.inverse = np.uint64(pow(int(self.base), -1, 1 << 64))
        self.pow = self.inv = np.ones(1, np.uint64)

    def _grow(self, n: int) -> None:
        if len(self.pow) < n:
            n = max(n, 1 << 16)
            for name, b in (("pow", self.base), ("inv", self.inverse)):
                steps = np.full(n, b, np.uint64)
                steps[0] = 1
                setattr(self, name, np.multiply.accumulate(steps))

    def prefix(self, data: np.ndarray) -> np.ndarray:
        """len + 1 prefix sums for :meth:`span`."""
        self._grow(len(data) + 1)
        out = np.zeros(len(data) + 1, np.uint64)
        np.cumsum(self.table[data] * self.pow[: len(data)], out=out[1:])
        return out

    def span(self, prefix: np.ndarray, start: np.ndarray, end: np.ndarray) -> np.ndarray:
        """Mixed hashes of data[start:end], equal for equal bytes wherever they stand."""
        return mix((prefix[end] - prefix[start]) * self.inv[start] + (end - start).astype(np.uint64))


_MASKS = np.array([(1 << 8 * k) - 1 for k in range(9)], np.uint64)
#: Strings longer than this are hashed and compared one by one.
LONG_STRING = 64


def lanes(data: np.ndarray) -> np.ndarray:
    """The eight bytes that begin at each offset, as one word each; zeros follow the last byte."""
    padded = np.concatenate([data, np.zeros(8, np.uint8)])
    return np.ndarray((len(data) + 1,), np.uint64, padded.data, strides=(1,))


def _lane(words: np.ndarray, at: np.ndarray, left: np.ndarray) -> np.ndarray:
    return words[at] & _MASKS[np.minimum(left, 8)]


def string_keys(data: np.ndarray, start: np.ndarray, end: np.ndarray, words: np.ndarray | None = None) -> np.ndarray:
    """64-bit keys of data[start:end]. Strings of one length up to eight bytes never share a key; longer ones are chained through :func:`mix`."""
    words = lanes(data) if words is None else words
    size = end - start
    key = mix(_lane(words, start, size))
    more, at = np.flatnonzero(size > 8), 8
    far = more[size[more] > LONG_STRING]
    more = more[size[more] <= LONG_STRING]
    while len(more):
        key[more] = mix(key[more] + np.uint64(0x9FB21C651E98DF25) + _lane(words, start[more] + at, size[more] - at))
        at += 8
        more = more[size[more] > at]
    for i in far.tolist():
        key[i] = int.from_bytes(hashlib.blake2b(data[start[i] : end[i]], digest_size=8).digest(), "little")
    return key


def same_strings(a: np.ndarray, a_start: np.ndarray, b: np.ndarray, b_start: np.ndarray, size: np.ndarray, a_words: np.ndarray | None = None, b_words: np.ndarray | None = None) -> np.ndarray:
    """Whether a[a_start:a_start + size] and b[b_start:b_start + size] are the same bytes, one by one."""
    a_words, b_words = lanes(a) if a_words is None else a_words, lanes(b) if b_words is None else b_words
    same = np.ones(len(size), bool)
    todo, at = np.flatnonzero(size <= LONG_STRING), 0
    todo = todo[size[todo] > 0]
    while len(todo):
        left = size[todo] - at
        ok = _lane(a_words, a_start[todo] + at, left) == _lane(b_words, b_start[todo] + at, left)
        same[todo[~ok]] = False
        at += 8
        todo = todo[ok & (left > 8)]
    for i in np.flatnonzero(size > LONG_STRING).tolist():
        same[i] = a[a_start[i] : a_start[i] + size[i]].tobytes() == b[b_start[i] : b_start[i] + size[i]].tobytes()
    return same


def distinct_strings(data: np.ndarray, start: np.ndarray, end: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(a place of each distinct string, the number of each place's string): by keys, then compared byte by byte."""
    words = lanes(data)
    key, size = string_keys(data, start, end, words), end - start
    _, where, number = np.unique(key, return_index=True, return_inverse=True)
    of = where[number]
    other = size[of] != size
    check = np.flatnonzero((size > 8) & ~other & (of != np.arange(len(of))))
    other[check] = ~same_strings(data, start[check], data, start[of[check]], size[check], words, words)
    if other.any():  # two strings with one key
        found: dict[bytes, int] = {}
        extra = []
        for i in np.flatnonzero(other).tolist():
            s = data[start[i] : end[i]].tobytes()
            if s not in found:
                found[s] = len(where) + len(extra)
                extra.append(i)
            number[i] = found[s]
        where = np.concatenate([where, extra])
    return where, number


#: Bytes of words: digits, letters and everything above ASCII; A-Z become a-z.
_LOWER = np.arange(256, dtype=np.uint8)
_LOWER[65:91] += 32
_IN_WORD = np.zeros(256, bool)
_IN_WORD[[*range(48, 58), *range(97, 123), *range(128, 256)]] = True


def separated(data: np.ndarray, offs: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The rows' bytes with one blank before each row and after the last, so that no run crosses two rows."""
    n = len(offs) - 1
    out = np.full(len(data) + n + 1, 32, np.uint8)
    out[np.arange(len(data)) + np.repeat(np.arange(1, n + 1), np.diff(offs))] = data
    return out, offs + np.arange(n + 1) + 1


def runs(mask: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(start, end) of the runs of True; the mask is False at both ends."""
    edge = np.flatnonzero(mask[1:] != mask[:-1]) + 1
    return edge[::2], edge[1::2]


def lower_words(data: np.ndarray, offs: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """(separated lower-case bytes, word starts, word ends, first word of each row and the total)."""
    flat, at = separated(data, offs)
    flat = _LOWER[flat]
    start, end = runs(_IN_WORD[flat])
    return flat, start, end, np.searchsorted(start, at)
