"""Exact token counts of texts and of their prefixes, by dynamic programming over prefixes.

The count of a prefix is the count of a shorter prefix plus one, where the shorter one ends where the
only fitting last token begins (see :mod:`bpe`). Inside a piece the recurrence runs over its prefixes; the
counts before each piece are added. Truncation and budget questions are read off these counts, without a second encoding.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ._text import blocks
from .bpe import SPACE, Encoder, char_classes, encoder, kept_fields

#: Contractions of three bytes, which are no piece until they are whole.
LONG_CONTRACTIONS = (b"'re", b"'ve", b"'ll")


class PrefixCounts:
    """Counts at every prefix of one text that ends with a whole character; ``starts`` and ``before``: its pieces and the tokens before each."""

    def __init__(self, e: Encoder, text: str | bytes | None, starts: np.ndarray | None = None, before: np.ndarray | None = None):
        self.e, self.raw = e, text if isinstance(text, bytes) else (text or "").encode()
        if starts is None:
            data = np.frombuffer(self.raw, np.uint8)
            starts, _, slot = e.pieces(data, np.array([0, len(data)]))
            before = np.concatenate([[0], np.cumsum(e.len[slot], dtype=np.int64)])
        self.starts, self.before = starts, before
        self._inside: dict[int, list[int]] = {}

    def _piece(self, k: int) -> bytes:
        return self.raw[int(self.starts[k]) : int(self.starts[k + 1]) if k + 1 < len(self.starts) else len(self.raw)]

    def _blank(self, k: int, size: int | None = None) -> bool:
        """Whether the first ``size`` bytes of a piece, or all of it, are white space; a special token is not."""
        p = self._piece(k)
        return p not in self.e.m.special and all(char_classes()[ord(c)] == SPACE for c in (p if size is None else p[:size]).decode())

    def _count(self, k: int, size: int) -> int:
        if k not in self._inside:
            self._inside[k] = self.e.prefix_counts(self._piece(k))
        return self._inside[k][size]

    def at(self, n_bytes: int) -> int:
        """Tokens of the first ``n_bytes`` bytes, which must end with a whole character, encoded alone.

        Where the text ends decides about the last piece in three cases: white space at the end is one piece, a contraction
        cut short is two, and a special token cut short is ordinary text. All else is read off.
        """
        n_bytes = max(0, min(n_bytes, len(self.raw)))
        if not n_bytes:
            return 0
        k = int(np.searchsorted(self.starts, n_bytes, "left")) - 1
        start, p = int(self.starts[k]), self._piece(k)
        size = n_bytes - start
        if p in self.e.m.special and size < len(p):
            j = max(0, k - 1)
            tail = np.frombuffer(self.raw[int(self.starts[j]) : n_bytes], np.uint8)
            return int(self.before[j]) + int(self.e.counts(tail, np.array([0, len(tail)]))[0])
        j = k
        if k and self._blank(k, size):
            while j and self._blank(j - 1):
                j -= 1
        if j < k:
            return int(self.before[j]) + len(self.e.piece(self.raw[int(self.starts[j]) : n_bytes]))
        if size == 2 and p in LONG_CONTRACTIONS:
            return int(self.before[k]) + len(self.e.piece(p[:1])) + len(self.e.piece(p[1:2]))
        return int(self.before[k + 1] if size == len(p) else self.before[k] + self._count(k, size))

    def ends(self, first: int, last: int) -> list[int]:
        """Prefix lengths in first + 1 .. last that end with a whole character."""
        return [n for n in range(first + 1, last + 1) if n == len(self.raw) or self.raw[n] & 0xC0 != 0x80]

    def every(self) -> tuple[list[int], list[int]]:
        """(prefix lengths, tokens of each): all prefixes that end with a whole character, the empty one first."""
        at = [0, *self.ends(0, len(self.raw))]
        return at, [self.at(n) for n in at]

    def longest_within(self, budget: int) -> int:
        """Bytes of the longest prefix with at most ``budget`` tokens; it ends with a whole character.

        A cut inside a piece changes no piece but the two before it, so none beyond the second piece over the budget can fit.
        """
        over = int(np.searchsorted(self.before, budget, "right"))
        if over >= len(self.before):
            return len(self.raw)
        for k in range(min(over + 1, len(self.starts) - 1), -1, -1):
            start = int(self.starts[k])
            for n in reversed(self.ends(start, start + len(self._piece(k)))):
                if self.at(n) <= budget:
                    return n
        return 0


def token_counts(df: DataFrame, tokenizer: str, limit: int = 512, text: str = "text", keep: tuple[str, ...] = ("doc_id",), table: bool = False) -> DataFrame:
    """``keep`` columns, ``n_bytes``, ``n_tokens``, ``over_limit`` and ``within_bytes`` (bytes of the longest prefix within the limit).

    With ``table``: also ``prefix_bytes`` and ``prefix_tokens``, the count at every prefix that ends with a whole character.
    Null and empty texts have no tokens and one prefix. One row out for each row in; columns outside ``keep`` and the text are dropped.
    """
    extra = [T.StructField(c, T.ArrayType(T.LongType())) for c in ("prefix_bytes", "prefix_tokens")] if table else []
    schema = T.StructType([*kept_fields(df, keep), T.StructField("n_bytes", T.LongType()), T.StructField("n_tokens", T.LongType()), T.StructField("over_limit", T.BooleanType()), T.StructField("within_bytes", T.LongType()), *extra])

    def run(batches):
        e = encoder(tokenizer)
        for part, data, offs in blocks(batches):
            begin, row, slot = e.pieces(data, offs)
            n = len(offs) - 1
            so_far = np.concatenate([[0], np.cumsum(e.len[slot].astype(np.int64))]) if len(slot) else np.zeros(1, np.int64)
            edge = np.searchsorted(row, np.arange(n + 1)) if len(row) else np.zeros(n + 1, np.int64)
            tokens = so_far[edge[1:]] - so_far[edge[:-1]]
            within, raw = np.diff(offs), data.tobytes()
            tables: list[list[list[int]]] = [[], []]
            for i in np.arange(n) if table else np.flatnonzero(tokens > limit):
                own = slice(int(edge[i]), int(edge[i + 1]))
                c = PrefixCounts(e, raw[int(offs[i]) : int(offs[i + 1])], begin[own] - offs[i], so_far[own.start : own.stop + 1] - so_far[own.start])
                if tokens[i] > limit:
                    within[i] = c.longest_within(limit)
                if table:
                    for kept, column in zip(tables, c.every()):
                        kept.append(column)
            cols = [*part.columns[:-1], pa.array(np.diff(offs)), pa.array(tokens), pa.array(tokens > limit), pa.array(within)]
            if table:
                cols += [pa.array(x, pa.list_(pa.int64())) for x in tables]
            yield pa.RecordBatch.from_arrays(cols, names=schema.names)

    return df.select(*keep, F.col(text).alias("text")).mapInArrow(run, schema)
