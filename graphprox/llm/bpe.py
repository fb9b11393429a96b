"""Byte-level BPE as a streaming transducer, with bounded lookahead and bounded memory.

The pre-tokeniser's pieces are reset points: no merge crosses them. Inside a piece the
machine keeps, for each prefix, the last token of that prefix's encoding. A token may
follow another one only if no merge would have crossed their border, and exactly one
vocabulary token that ends at a prefix's end fits that rule, so the last tokens of all
prefixes chain back to the exact encoding. For an unbounded piece the machine emits a
token as soon as every chain that a later symbol could still extend runs through it; a
token is at most ``lookahead + 1`` bytes long, hence only the last ``lookahead`` prefixes
can be extended. Pieces that were seen before come from a bounded cache, which compares whole pieces.

Null texts encode as empty; a special token's string inside a text becomes that token,
as the tokenizers library does by default.
"""

from __future__ import annotations

import codecs
import hashlib
import json
import re
import sys
import unicodedata
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ._text import blocks, distinct_strings

#: Unicode White_Space code points.
WHITE_SPACE = [*range(9, 14), 32, 0x85, 0xA0, 0x1680, *range(0x2000, 0x200B), 0x2028, 0x2029, 0x202F, 0x205F, 0x3000]
OTHER, LETTER, NUMBER, SPACE = 0, 1, 2, 3
#: No letter and no number from here on.
LAST_PLANE = 0x40000
SHORT_PIECE = 48
CACHE_PIECES = 400_000
MEMO_PREFIXES = 120_000


def byte_letters() -> dict[str, int]:
    """The printable stand-ins of the byte-level alphabet, by rule: visible Latin-1 stands for itself, the rest follows from 256 on."""
    own = [*range(33, 127), *range(161, 173), *range(174, 256)]
    rest = [b for b in range(256) if b not in set(own)]
    return {chr(b): b for b in own} | {chr(256 + i): b for i, b in enumerate(rest)}


@lru_cache(maxsize=1)
def char_classes() -> np.ndarray:
    """Class of every code point."""
    kinds = {"L": LETTER, "N": NUMBER}
    table = np.full(sys.maxunicode + 1, OTHER, np.uint8)
    table[:LAST_PLANE] = np.fromiter((kinds.get(unicodedata.category(chr(c))[0], OTHER) for c in range(LAST_PLANE)), np.uint8, LAST_PLANE)
    table[WHITE_SPACE] = SPACE
    return table


def code_points(data: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(byte offset, code point) of every character of valid UTF-8."""
    starts = np.flatnonzero((data & 0xC0) != 0x80)
    points = data[starts].astype(np.uint32)
    multi = np.flatnonzero(points >= 0x80)
    if len(multi):
        at, lead = starts[multi], points[multi]
        pad = np.concatenate([data, np.zeros(3, np.uint8)]).astype(np.uint32)
        b1, b2, b3 = pad[at + 1] & 63, pad[at + 2] & 63, pad[at + 3] & 63
        points[multi] = np.where(lead < 0xE0, (lead & 31) << 6 | b1, np.where(lead < 0xF0, (lead & 15) << 12 | b1 << 6 | b2, (lead & 7) << 18 | b1 << 12 | b2 << 6 | b3))
    return starts, points


def piece_starts(data: np.ndarray, offs: np.ndarray, special: re.Pattern | None) -> tuple[np.ndarray, np.ndarray]:
    """Byte offsets where pieces begin, for all rows of a block at once, and which pieces are special tokens.

    Pieces: a contraction suffix; a run of letters, numbers or other signs with one blank before it;
    white space up to the last one before a word; white space alone.
    """
    n_bytes = len(data)
    if not n_bytes:
        return np.zeros(0, np.int64), np.zeros(0, bool)
    starts, points = code_points(data)
    n = len(starts)
    kind = char_classes()[points]
    cut = np.zeros(n + 1, bool)  # a text or a stretch between special tokens begins here
    edges = offs[:-1][np.diff(offs) > 0]
    cut[np.searchsorted(starts, edges)] = True
    cut[n] = True
    marks = []
    if special is not None:
        raw = data.tobytes()
        for m in special.finditer(raw):
            row = np.searchsorted(offs, m.start(), "right")
            if m.end() <= offs[row]:
                a, b = np.searchsorted(starts, [m.start(), m.end()])
                cut[a] = cut[b] = True
                marks.append((a, b))
    first, last = cut[:-1], cut[1:]
    prev = np.empty(n, np.uint8)
    prev[0], prev[1:] = 255, kind[:-1]
    run = first | (kind != prev)
    blank_before = np.zeros(n, bool)
    blank_before[1:] = (points[:-1] == 32) & ~first[1:]
    space = kind == SPACE
    word_next = np.zeros(n, bool)
    word_next[:-1] = ~space[1:]
    begin = np.where(space, run | (word_next & ~last), run & ~blank_before)
    for i in np.flatnonzero((points == 39) & begin & ~space & ~last):
        if i + 1 >= n or kind[i + 1] != LETTER:
            continue
        a = chr(points[i + 1])
        two = a + chr(points[i + 2]) if i + 2 < n and not cut[i + 2] else ""
        size = 1 if a in "stmd" else 2 if two in ("re", "ve", "ll") else 0
        if size:
            begin[i + 1] = False
            if i + 1 + size < n and not cut[i + 1 + size] and kind[i + 1 + size] == LETTER:
                begin[i + 1 + size] = True
    flag = np.zeros(n, bool)
    for a, b in marks:
        begin[a:b] = False
        begin[a] = flag[a] = True
    at = np.flatnonzero(begin)
    return starts[at], flag[at]


class Merges:
    """Vocabulary and merge list, with the border test between neighbouring tokens."""

    def __init__(self, path: str):
        spec = json.load(open(path, encoding="utf-8"))
        letters = byte_letters()
        raw = lambda s: bytes(letters[c] for c in s)
        self.special = {t["content"].encode(): t["id"] for t in spec["added_tokens"]}
        ids = {raw(s): i for s, i in spec["model"]["vocab"].items() if s.encode() not in self.special}
        self.size = 1 + max([*ids.values(), *self.special.values()])
        self.rank: dict[int, int] = {}
        self.born, self.left, self.right = [-1] * self.size, [0] * self.size, [0] * self.size
        for r, m in enumerate(spec["model"]["merges"]):
            a, b = (raw(x) for x in (m.split(" ") if isinstance(m, str) else m))
            i, j, k = ids[a], ids[b], ids[a + b]
            self.rank[i << 32 | j] = r
            if self.born[k] < 0:
                self.born[k], self.left[k], self.right[k] = r, i, j
        self.ids = {t: i for t, i in ids.items() if len(t) == 1 or self.born[i] >= 0}
        self.bytes_of: list[bytes] = [b""] * self.size
        for t, i in [*ids.items(), *self.special.items()]:
            self.bytes_of[i] = t
        self.longest = max(map(len, self.ids))
        #: A later symbol can only extend chains that end within so many bytes.
        self.lookahead = self.longest - 1
        self.pattern = re.compile(b"|".join(re.escape(s) for s in sorted(self.special, key=len, reverse=True))) if self.special else None
        self._fits: dict[int, bool] = {}

    def fits(self, a: int, b: int) -> bool:
        """Whether tokens a, b stay apart: walk back in time along both borders, looking for an earlier merge across."""
        key = a << 32 | b
        known = self._fits.get(key)
        if known is None:
            known = self._apart(a, b)
            if len(self._fits) > MEMO_PREFIXES:
                self._fits.clear()
            self._fits[key] = known
        return known

    def _apart(self, u: int, v: int) -> bool:
        until_u = until_v = 1 << 60
        while True:
            r = self.rank.get(u << 32 | v)
            if r is not None and r < until_u and r <= until_v:
                return False
            ru, rv = self.born[u], self.born[v]
            if ru < 0 and rv < 0:
                return True
            if ru > rv:
                until_u, u = ru, self.right[u]
            else:
                until_v, v = rv, self.left[v]


class StreamEncoder:
    """The transducer for one unbounded piece: feed bytes, get tokens once they are stable.

    Holds the prefixes since the last stable border and no more.
    """

    def __init__(self, merges: Merges):
        self.m, self.raw, self.last = merges, bytearray(), [-1]

    def feed(self, chunk: bytes) -> list[int]:
        m, out = self.m, []
        for byte in chunk:
            self.raw.append(byte)
            n = len(self.raw)
            self.last.append(self._last(n))
            if n > 4 * m.longest:
                out += self._stable()
        return out

    def _last(self, n: int) -> int:
        m, last, raw = self.m, self.last, bytes(self.raw[max(0, n - self.m.longest) : n])
        for size in range(len(raw), 0, -1):
            t = m.ids.get(raw[-size:])
            if t is not None:
                before = last[n - size]
                if before == -1 or before >= 0 and m.fits(before, t):
                    return t
        raise ValueError("the vocabulary lacks a byte")

    def _back(self, n: int) -> list[int]:
        """Borders of the chain that ends at prefix n, descending."""
        at = [n]
        while n > 0:
            n -= len(self.m.bytes_of[self.last[n]])
            at.append(n)
        return at

    def _stable(self) -> list[int]:
        n = len(self.raw)
        common = set(self._back(n))
        for end in range(n - 1, n - self.m.longest, -1):
            common &= set(self._back(end))
            if max(common) == 0:
                return []
        border = max(common)
        out = self._tokens(border)
        self.raw = self.raw[border:]
        keep = self.last[border:]
        keep[0] = out[-1]  # the token before the border stays known, for the border test
        self.last = keep
        return out

    def _tokens(self, n: int) -> list[int]:
        out = []
        while n > 0:
            out.append(self.last[n])
            n -= len(self.m.bytes_of[self.last[n]])
        return out[::-1]

    def finish(self) -> list[int]:
        out = self._tokens(len(self.raw))
        self.raw, self.last = bytearray(), [-1]
        return out


class Encoder:
    """Encodes blocks of texts; keeps the tokens of a bounded number of pieces, found by their bytes."""

    def __init__(self, path: str, library: bool = False):
        """library: new pieces go to the tokenizers library and not through the recurrence."""
        self.m, self.outside = Merges(path), None
        if library:
            from tokenizers import Tokenizer

            self.outside = Tokenizer.from_file(path)
            self.outside.no_truncation()
            self.outside.no_padding()
        self.memo: dict[bytes, tuple[int, ...]] = {}
        self._reset()

    def _reset(self) -> None:
        self.number: dict[bytes, int] = {}
        self.at = np.zeros(0, np.int64)
        self.len = np.zeros(0, np.int32)
        self.flat = np.zeros(0, np.int32)

    def prefix_tokens(self, p: bytes) -> tuple[int, ...]:
        """Tokens of a prefix: those of a shorter prefix and the one last token that fits behind them."""
        memo = self.memo
        known = memo.get(p)
        if known is not None:
            return known
        get, fits, out = self.m.ids.get, self.m._fits.get, None
        t = get(p)
        if t is not None:
            out = (t,)
        else:
            for start in range(1, len(p)):
                t = get(p[start:])
                if t is not None:
                    before = memo.get(p[:start]) or self.prefix_tokens(p[:start])
                    ok = fits(before[-1] << 32 | t)
                    if self.m.fits(before[-1], t) if ok is None else ok:
                        out = (*before, t)
                        break
        if len(memo) > MEMO_PREFIXES:
            memo.clear()
        memo[p] = out
        return out

    def piece(self, p: bytes) -> tuple[int, ...] | list[int]:
        """Tokens of one piece."""
        if p in self.m.special:
            return [self.m.special[p]]
        if len(p) > SHORT_PIECE:
            s = StreamEncoder(self.m)
            return s.feed(p) + s.finish()
        return self.prefix_tokens(p)

    def _by_library(self, pieces: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
        """(tokens of each piece, all tokens in order)."""
        special = np.fromiter((self.m.special.get(p, -1) for p in pieces), np.int32, len(pieces))
        plain = np.flatnonzero(special < 0)
        got = self.outside.encode([pieces[i].decode() for i in plain.tolist()], is_pretokenized=True, add_special_tokens=False)
        lens = np.ones(len(pieces), np.int32)
        lens[plain] = np.bincount(np.array(got.word_ids, np.int64), minlength=len(plain))
        flat = np.repeat(special, lens)
        flat[flat < 0] = got.ids
        return lens, flat

    def prefix_counts(self, p: bytes) -> list[int]:
        """Tokens of each prefix of a piece, the empty one first: the recurrence with the chain's length in place of the chain."""
        if len(p) <= SHORT_PIECE:
            return [0, *(len(self.prefix_tokens(p[:n])) for n in range(1, len(p) + 1))]
        s, counts = StreamEncoder(self.m), [0]
        s.raw = bytearray(p)
        for n in range(1, len(p) + 1):
            s.last.append(s._last(n))
            counts.append(counts[n - len(self.m.bytes_of[s.last[n]])] + 1)
        return counts

    def _learn(self, pieces: list[bytes]) -> np.ndarray:
        """Numbers of pieces that are not known yet."""
        if self.outside:
            lens, flat = self._by_library(pieces)
        else:
            found = [self.piece(p) for p in pieces]
            lens = np.fromiter(map(len, found), np.int32, len(found))
            flat = np.fromiter((t for x in found for t in x), np.int32, int(lens.sum()))
        at = len(self.flat) + np.concatenate([[0], np.cumsum(lens[:-1], dtype=np.int64)])
        first = len(self.at)
        self.flat, self.at, self.len = np.concatenate([self.flat, flat]), np.concatenate([self.at, at]), np.concatenate([self.len, lens])
        self.number.update(zip(pieces, range(first, first + len(pieces))))
        return np.arange(first, first + len(pieces))

    def pieces(self, data: np.ndarray, offs: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """For every piece of a block: where it begins, its row, and its number (all pieces are known on return)."""
        begin, _ = piece_starts(data, offs, self.m.pattern)
        if not len(begin):
            return begin, begin, begin
        end = np.concatenate([begin[1:], [len(data)]])
        where, kind = distinct_strings(data, begin, end)
        if len(self.number) > CACHE_PIECES:
            self._reset()
        raw, known = data.tobytes(), self.number.get
        listed = [raw[s:e] for s, e in zip(begin[where].tolist(), end[where].tolist())]
        number = np.fromiter((known(p, -1) for p in listed), np.int64, len(listed))
        new = np.flatnonzero(number < 0)
        if len(new):
            number[new] = self._learn([listed[i] for i in new.tolist()])
        return begin, np.searchsorted(offs, begin, "right") - 1, number[kind]

    def counts(self, data: np.ndarray, offs: np.ndarray) -> np.ndarray:
        """Tokens of each row."""
        _, row, slot = self.pieces(data, offs)
        return np.bincount(row, weights=self.len[slot], minlength=len(offs) - 1).astype(np.int64)

    def encode(self, data: np.ndarray, offs: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(token ids, row offsets into them)."""
        _, row, slot = self.pieces(data, offs)
        if not len(row):
            return np.zeros(0, np.int32), np.zeros(len(offs), np.int64)
        lens = self.len[slot].astype(np.int64)
        ends = np.cumsum(lens)
        ids = self.flat[np.repeat(self.at[slot] - (ends - lens), lens) + np.arange(ends[-1])]
        per_row = np.bincount(row, weights=lens, minlength=len(offs) - 1).astype(np.int64)
        return ids, np.concatenate([[0], np.cumsum(per_row)])


class StreamDecoder:
    """Token ids to text in any portions: holds at most the bytes of one unfinished character."""

    def __init__(self, merges: Merges):
        self.bytes_of, self.state = merges.bytes_of, codecs.getincrementaldecoder("utf-8")("replace")

    def feed(self, ids) -> str:
        b = self.bytes_of
        return self.state.decode(b"".join([b[i] for i in ids]))

    def finish(self) -> str:
        return self.state.decode(b"", True)


@lru_cache(maxsize=2)
def encoder(path: str, library: bool = False) -> Encoder:
    """One encoder for each Python worker, kept between tasks."""
    return Encoder(path, library)


def kept_fields(df: DataFrame, keep: tuple[str, ...]) -> list[T.StructField]:
    return [df.schema[c] for c in keep]


def encode_texts(df: DataFrame, tokenizer: str, text: str = "text", keep: tuple[str, ...] = ("doc_id",)) -> DataFrame:
    """``keep`` columns and ``ids``, the whole text's tokens; other columns of ``df`` are dropped."""

    def run(batches):
        e = encoder(tokenizer)
        for part, data, offs in blocks(batches):
            ids, at = e.encode(data, offs)
            yield pa.RecordBatch.from_arrays([*part.columns[:-1], pa.ListArray.from_arrays(pa.array(at, pa.int32()), pa.array(ids))], names=[*keep, "ids"])

    schema = T.StructType([*kept_fields(df, keep), T.StructField("ids", T.ArrayType(T.IntegerType()))])
    return df.select(*keep, F.col(text).alias("text")).mapInArrow(run, schema)


def decode_ids(df: DataFrame, tokenizer: str, ids: str = "ids", keep: tuple[str, ...] = ("doc_id",)) -> DataFrame:
    """``keep`` columns and ``text``; null ids give the empty text."""

    def run(batches):
        m = encoder(tokenizer).m
        for b in batches:
            texts = []
            for row in b.column(len(keep)).to_pylist():
                d = StreamDecoder(m)
                texts.append(d.feed(row or []) + d.finish())
            yield pa.RecordBatch.from_arrays([*b.columns[:-1], pa.array(texts, pa.string())], names=[*keep, "text"])

    schema = T.StructType([*kept_fields(df, keep), T.StructField("text", T.StringType())])
    return df.select(*keep, F.col(ids).alias("ids")).mapInArrow(run, schema)


def round_trip(df: DataFrame, tokenizer: str, text: str = "text", keep: tuple[str, ...] = ("doc_id",), with_text: bool = False) -> DataFrame:
    """Encode and decode each whole text in one pass over the data.

    Returns ``keep`` columns, ``n_tokens``, ``ids_sha256`` (decimal ids joined by commas), ``decoded_sha256``
    and, if asked for, ``decoded``. Null and empty texts: no tokens, hashes of nothing. One row for each input row;
    repeated rows stay; columns outside ``keep`` and the text are dropped, so their names cannot clash.
    """
    extra = [T.StructField("decoded", T.StringType())] if with_text else []
    schema = T.StructType([*kept_fields(df, keep), T.StructField("n_tokens", T.LongType()), T.StructField("ids_sha256", T.StringType()), T.StructField("decoded_sha256", T.StringType()), *extra])

    def run(batches):
        e = encoder(tokenizer)
        names = [str(i) for i in range(e.m.size)]
        for part, data, offs in blocks(batches):
            ids, at = e.encode(data, offs)
            listed, at = ids.tolist(), at.tolist()
            words = [names[i] for i in listed]
            sha, back, texts = [], [], []
            for a, b in zip(at, at[1:]):
                sha.append(hashlib.sha256(",".join(words[a:b]).encode()).hexdigest())
                d = StreamDecoder(e.m)
                decoded = d.feed(listed[a:b]) + d.finish()
                back.append(hashlib.sha256(decoded.encode()).hexdigest())
                if with_text:
                    texts.append(decoded)
            cols = [*part.columns[:-1], pa.array(np.diff(at), pa.int64()), pa.array(sha, pa.string()), pa.array(back, pa.string())]
            yield pa.RecordBatch.from_arrays(cols + ([pa.array(texts, pa.string())] if with_text else []), names=schema.names)

    return df.select(*keep, F.col(text).alias("text")).mapInArrow(run, schema)
