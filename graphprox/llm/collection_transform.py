"""The Burrows-Wheeler transform of a collection, column by column from the texts' ends, with common prefixes, in files.

A round inserts one more symbol of every text that is long enough: the suffix one longer than that of the round before. Where it
goes follows from the transform so far (symbols before its place, and smaller symbols in all), and its common prefix with the rows around
it is one more than the least common prefix between their rows. The transform, the common prefixes and the places of the suffixes are
files that a round reads from the front and writes anew, block by block.

As many rounds as the longest text has bytes, each over all that is there: this is for a shard of short texts, and the reference
against which the segment-wise order of :mod:`suffix_dedup` is held.
"""

from __future__ import annotations

import os

import numpy as np

BLOCK = 1 << 18
_FILES = {"symbols": np.int16, "common": np.int32, "places": np.int64}


class CollectionTransform:
    """``symbols`` (-1: a text begins here), ``common`` (with the row before) and ``places`` (text << 32 | offset), in suffix order."""

    def __init__(self, texts: list[bytes], folder: str):
        self.folder, self.texts = folder, texts
        self.size = np.array([len(t) for t in texts], np.int64)
        m = len(texts)
        self._write("symbols", [np.array([t[-1] if t else -1 for t in texts], np.int16)])
        self._write("common", [np.zeros(m, np.int32)])
        self._write("places", [np.arange(m, dtype=np.int64) << 32 | self.size])
        row = np.arange(m)
        self.rounds = int(self.size.max(initial=0))
        for k in range(1, self.rounds + 1):
            row = self._round(k, row)

    def path(self, name: str) -> str:
        return os.path.join(self.folder, name)

    def column(self, name: str) -> np.ndarray:
        return np.fromfile(self.path(name), _FILES[name])

    def _blocks(self, name: str):
        kind = np.dtype(_FILES[name])
        with open(self.path(name), "rb") as f:
            while raw := f.read(BLOCK * kind.itemsize):
                yield np.frombuffer(raw, kind)

    def _write(self, name: str, blocks) -> None:
        with open(self.path(name) + ".new", "wb") as f:
            for b in blocks:
                b.astype(_FILES[name]).tofile(f)
        os.replace(self.path(name) + ".new", self.path(name))

    def _merged(self, name: str, before: np.ndarray, values: np.ndarray, changed: tuple[np.ndarray, np.ndarray] | None = None):
        """The file's blocks with ``values`` put before the old rows ``before``; ``changed`` (rows, values) replaces old rows."""
        at = 0
        for block in self._blocks(name):
            if changed is not None:
                a, z = np.searchsorted(changed[0], [at, at + len(block)])
                block = block.copy()
                block[changed[0][a:z] - at] = changed[1][a:z]
            a, z = np.searchsorted(before, [at, at + len(block)])
            yield np.insert(block, before[a:z] - at, values[a:z])
            at += len(block)
        yield values[np.searchsorted(before, at) :]

    def _round(self, k: int, row: np.ndarray) -> np.ndarray:
        """Insert the suffixes of length ``k``; ``row`` is that of each text's suffix of length k - 1. Returns the rows of the new ones."""
        who = np.flatnonzero(self.size >= k)
        own = np.array([self.texts[i][-k] for i in who.tolist()], np.int64)
        ahead = np.array([self.texts[i][-k - 1] if self.size[i] > k else -1 for i in who.tolist()], np.int64)
        symbols = self.column("symbols").astype(np.int64)
        order = np.argsort(symbols, kind="stable")  # rows by symbol: the rows of the next list, but for the ends of texts
        first = np.searchsorted(symbols[order], np.arange(-1, 257))
        rank = np.empty(len(symbols), np.int64)
        rank[order] = np.arange(len(symbols))
        place = rank[row[who]]
        target = place - first[1] + len(self.size)  # behind the ends of all texts
        common = self.column("common")
        low = [common]
        while 1 << len(low) <= len(common):
            low.append(np.minimum(low[-1][: -(1 << len(low) - 1)], low[-1][1 << len(low) - 1 :]))

        def shared(left: np.ndarray, right: np.ndarray) -> np.ndarray:
            """One more than the least common prefix in left + 1 .. right."""
            level = np.floor(np.log2(np.maximum(right - left, 1))).astype(np.int64)
            out = np.zeros(len(left), np.int64)
            for v in np.unique(level).tolist():
                x = np.flatnonzero(level == v)
                out[x] = np.minimum(low[v][left[x] + 1], low[v][right[x] - (1 << v) + 1])
            return out + 1

        start, end = first[own + 1], first[own + 2]
        new = np.zeros(len(who), np.int64)
        has = np.flatnonzero(place > start)
        new[has] = shared(order[place[has] - 1], row[who[has]])
        into = np.argsort(target, kind="stable")
        target, place, end, who, own, ahead, new = (x[into] for x in (target, place, end, who, own, ahead, new))
        before = target - np.arange(len(target))
        # the old row behind a new one, if it begins with the same symbol and no other new row stands between
        last = np.concatenate([target[1:] != target[:-1] + 1, [True]]) if len(target) else np.zeros(0, bool)
        nxt = np.flatnonzero(last & (place + 1 < end))
        changed = (before[nxt], shared(row[who[nxt]], order[place[nxt] + 1]))
        self._write("common", self._merged("common", before, new, changed))
        self._write("symbols", self._merged("symbols", before, ahead))
        self._write("places", self._merged("places", before, who.astype(np.int64) << 32 | (self.size[who] - k)))
        out = row.copy()
        out[who] = target
        # rows of the texts that have ended are not asked for again
        return out

    def repeats(self, length: int) -> list[list[tuple[int, int]]]:
        """Merged runs of each text that are covered by a ``length``-byte string which also starts elsewhere."""
        common, places = self.column("common"), self.column("places")
        near = np.maximum(common, np.append(common[1:], 0))
        runs: list[list[tuple[int, int]]] = [[] for _ in self.texts]
        for p in np.sort(places[near >= length]).tolist():
            i, s = p >> 32, p & 0xFFFFFFFF
            if runs[i] and s <= runs[i][-1][1]:
                runs[i][-1] = (runs[i][-1][0], s + length)
            else:
                runs[i].append((s, s + length))
        return runs
