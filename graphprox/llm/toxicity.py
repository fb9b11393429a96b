"""Toxic spans by a linear-chain conditional random field, and document scores from its marginals.

Rows carry one label for a whole text, so tokens are labelled by rule first: a word in a toxic text is toxic if it
has a feature (the word, a prefix, a suffix) that toxic training texts hold far more often than the others. The
field is then fitted to these token labels: feature weights and label transitions, by gradient of the likelihood
with a square penalty. Forward-backward gives each token's probability; a small logistic model, fitted on the
training texts, turns a text's marginals into its score.
"""

from __future__ import annotations

import pickle

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ._chains import marginals
from ._text import blocks, distinct_strings, lanes, lower_words, string_keys

#: Labelled rows for training, for each label, and the bytes of their texts in all.
TRAINING_ROWS = 1000
TRAINING_BYTES = 12 << 20
PREFIXES, SUFFIXES = (3, 4, 5, 6), (4,)
ROUNDS = 25
#: Likelihood-ratio statistic from which a feature counts as a cue.
SURPRISE = 15.0


def _features(flat: np.ndarray, start: np.ndarray, end: np.ndarray) -> np.ndarray:
    """Feature keys of each word, one column a kind; a prefix as long as the word is a feature of its own."""
    words = lanes(flat)
    cols = [string_keys(flat, start, end, words)]
    cols += [string_keys(flat, start, np.minimum(start + k, end), words) ^ np.uint64(k * 0x1F123BB5) for k in PREFIXES]
    cols += [string_keys(flat, np.maximum(end - k, start), end, words) ^ np.uint64(k * 0x2545F491) for k in SUFFIXES]
    return np.stack(cols, axis=1)


class Field:
    """The fitted model. Without training texts of both labels it scores every text as the training texts' common label."""

    def __init__(self, texts: list[str | None], toxic: list[int], prior: float):
        self.constant = None
        y = np.array(toxic, bool)
        if not len(y) or y.all() or not y.any():
            self.constant = float(len(y) > 0 and y.all())
            return
        raw = [(t or "").encode() for t in texts]
        offs = np.concatenate([[0], np.cumsum([len(r) for r in raw])]).astype(np.int64)
        flat, start, end, first = lower_words(np.frombuffer(b"".join(raw), np.uint8), offs)
        row = np.repeat(np.arange(len(raw)), np.diff(first))
        # features belong to words: found once for each distinct word, then told to its places
        at, word = distinct_strings(flat, start, end)
        feature = _features(flat, start[at], end[at])
        keys, code_of = np.unique(feature.ravel(), return_inverse=True)
        code_of = code_of.reshape(feature.shape).astype(np.int32)
        seen_row, seen_word = np.divmod(np.unique(row * len(at) + word), max(len(at), 1))
        held = np.unique((seen_row[:, None] * max(len(keys), 1) + code_of[seen_word]).ravel())  # each feature once a row
        seen_row, seen = np.divmod(held, max(len(keys), 1))
        bad = np.bincount(seen[y[seen_row]], minlength=len(keys))
        good = np.bincount(seen[~y[seen_row]], minlength=len(keys))
        del held, seen_row, seen_word, seen
        code = code_of[word]
        ratio = np.log((bad + 0.5) / (y.sum() + 1)) - np.log((good + 0.5) / ((~y).sum() + 1))
        share, both = y.mean(), np.maximum(bad + good, 1)
        surprise = 2 * (bad * np.log(np.maximum(bad, 0.5) / (both * share)) + good * np.log(np.maximum(good, 0.5) / (both * (1 - share))))
        cue = (ratio >= 2.5) & (surprise >= SURPRISE)  # often enough that chance among many features does not explain it
        label = cue[code].any(1) & y[row]
        use = cue.copy()
        use[np.unique(code[label])] = True
        use &= bad + good >= 3
        self.keys = keys[use]
        slot = np.where(use, np.cumsum(use) - 1, -1).astype(np.int32)[code]
        self.weight, self.bias = np.zeros(len(self.keys) + 1), -3.0
        self.transition = np.array([[0.97, 0.03], [0.7, 0.3]])
        self._fit(slot, label, first)
        self._calibrate(self._summary(self._probabilities(slot, first), first), y, prior)

    def _fit(self, slot: np.ndarray, label: np.ndarray, first: np.ndarray) -> None:
        n, before = len(label), np.zeros(len(label), np.int64)
        before[1:] = label[:-1]
        before[first[:-1][np.diff(first) > 0]] = 0
        pairs = np.bincount(before * 2 + label, minlength=4).reshape(2, 2).astype(float)
        logs = np.log(self.transition)
        speed_w, speed_b, speed_t = np.full(len(self.weight), 1e-8), 1e-8, np.full((2, 2), 1e-8)
        hit = slot >= 0
        where, which = np.nonzero(hit)[0], slot[hit]
        for _ in range(ROUNDS):
            potential = np.ones((n, 2))
            potential[:, 1] = np.exp(np.clip(self._emission(slot), -30, 30))
            p, joint = marginals(potential, np.exp(logs), first, pairs=True)
            off = label - p[:, 1]
            g = np.bincount(which, weights=off[where], minlength=len(self.weight)) - 0.02 * self.weight
            b, t = off.sum(), pairs - joint
            speed_w += g * g
            speed_b += b * b
            speed_t += t * t
            self.weight += 0.6 * g / np.sqrt(speed_w)
            self.bias += 0.6 * b / np.sqrt(speed_b)
            logs += 0.3 * t / np.sqrt(speed_t)
            logs -= logs.max()
        self.transition = np.exp(logs)

    def _emission(self, slot: np.ndarray) -> np.ndarray:
        w = np.append(self.weight[:-1], 0.0)
        return self.bias + w[slot].sum(1)

    def _probabilities(self, slot: np.ndarray, first: np.ndarray) -> np.ndarray:
        potential = np.ones((len(slot), 2))
        potential[:, 1] = np.exp(np.clip(self._emission(slot), -30, 30))
        return marginals(potential, self.transition, first)[:, 1] if len(slot) else np.zeros(0)

    @staticmethod
    def _summary(p: np.ndarray, first: np.ndarray) -> np.ndarray:
        """Of each row: log odds of its most toxic token, logarithm of its expected toxic tokens, and that of its share."""
        rows, count = len(first) - 1, np.diff(first)
        top, total = np.zeros(rows), np.zeros(rows)
        some = np.flatnonzero(count > 0)
        if len(some):
            top[some] = np.maximum.reduceat(p, first[:-1][some])
            total[some] = np.add.reduceat(p, first[:-1][some])
        top = np.clip(top, 1e-6, 1 - 1e-6)
        return np.stack([np.ones(rows), np.log(top / (1 - top)), np.log(total + 1e-3), np.log((total + 1e-3) / (count + 1))], axis=1)

    def _calibrate(self, x: np.ndarray, y: np.ndarray, prior: float) -> None:
        prior = min(max(prior, 0.01), 0.99)
        weight = np.where(y, prior / y.mean(), (1 - prior) / (1 - y.mean()))
        self.line = np.zeros(x.shape[1])
        for _ in range(25):
            p = 1 / (1 + np.exp(-np.clip(x @ self.line, -30, 30)))
            h = (x * (weight * p * (1 - p))[:, None]).T @ x + 0.5 * np.eye(x.shape[1])
            self.line += np.linalg.solve(h, x.T @ (weight * (y - p)) - 0.5 * self.line)

    def tag(self, data: np.ndarray, offs: np.ndarray):
        """(score of each row, word starts, ends, row of each word, probability of each word); offsets in separated bytes."""
        flat, start, end, first = lower_words(data, offs)
        row = np.repeat(np.arange(len(offs) - 1), np.diff(first))
        if self.constant is not None:
            return np.full(len(offs) - 1, self.constant), start, end, row, np.full(len(start), self.constant)
        if len(self.keys) and len(start):
            feature = _features(flat, start, end)
            slot = np.minimum(np.searchsorted(self.keys, feature), len(self.keys) - 1)
            slot = np.where(self.keys[slot] == feature, slot, -1)
        else:
            slot = np.full((len(start), 1), -1)
        p = self._probabilities(slot, first)
        x = self._summary(p, first)
        return 1 / (1 + np.exp(-np.clip(x @ self.line, -30, 30))), start, end, row, p


def train(df: DataFrame, labels: DataFrame, text: str = "text", doc_id: str = "doc_id", toxic: str = "toxic", rows: int = TRAINING_ROWS, most_bytes: int = TRAINING_BYTES) -> Field:
    """Fit on ``rows`` labelled rows of each label, those with the smallest hashes of their ids, or all where there are fewer.

    Whole texts are used, in the order of the hashes; of each label a text that would exceed half of ``most_bytes`` is passed over.
    One task fits the model. Rows without an id or a label are left out; repeated rows count once.
    """
    known = labels.where(F.col(toxic).isNotNull() & F.col(doc_id).isNotNull()).select(F.col(doc_id).alias("_id"), (F.col(toxic).cast("int") == 1).alias("_y"))
    sizes = {r[0]: r[1] for r in known.groupBy("_y").count().collect()}
    total = sum(sizes.values())
    prior = sizes.get(True, 0) / total if total else 0.0
    near = [known.where(F.col("_y") == y).select("_id", "_y", F.xxhash64(F.lit(5), "_id").alias("_h")).distinct().orderBy("_h", "_id").limit(rows) for y in (False, True)]
    chosen = near[0].unionByName(near[1])  # at most twice ``rows``
    sample = df.select(F.col(doc_id).alias("_id"), F.col(text).alias("_text")).join(F.broadcast(chosen), "_id").select("_h", "_y", "_text").repartition(1)

    def fit(batches):
        got = sorted({(h, t or "", y) for b in batches for h, y, t in zip(*(c.to_pylist() for c in b.columns))})
        left, texts, toxic_ = {y: most_bytes // 2 for y in (False, True)}, [], []
        for _, t, y in got:
            size = len(t.encode())
            if size <= left[y]:
                left[y] -= size
                texts.append(t)
                toxic_.append(int(y))
        yield pa.RecordBatch.from_arrays([pa.array([pickle.dumps(Field(texts, toxic_, prior))], pa.binary())], names=["model"])

    fitted = sample.mapInArrow(fit, "model binary").collect()
    return pickle.loads(fitted[0][0]) if fitted else Field([], [], prior)


def score(df: DataFrame, model: Field, text: str = "text", keep: tuple[str, ...] = ("doc_id",), spans: bool = False, cut: float = 0.5) -> DataFrame:
    """``keep`` columns, ``score`` (0 to 1), ``predicted`` and with ``spans`` the byte offsets (start, end, probability) of words at or over ``cut``.

    Null and empty texts get the score of a text without toxic words. One row out for each row in; other columns are dropped.
    """
    held = df.sparkSession.sparkContext.broadcast(model)
    span = T.ArrayType(T.StructType([T.StructField("start", T.LongType()), T.StructField("end", T.LongType()), T.StructField("p", T.DoubleType())]))
    schema = T.StructType([*[df.schema[c] for c in keep], T.StructField("score", T.DoubleType()), T.StructField("predicted", T.IntegerType()), *([T.StructField("spans", span)] if spans else [])])

    def run(batches):
        for part, data, offs in blocks(batches, "_text"):
            s, start, end, row, p = held.value.tag(data, offs)
            cols = [*part.columns[:-1], pa.array(s), pa.array((s >= 0.5).astype(np.int32))]
            if spans:
                per = [[] for _ in range(len(offs) - 1)]
                shift = offs[:-1] + np.arange(1, len(offs))
                for i in np.flatnonzero(p >= cut).tolist():
                    r = int(row[i])
                    per[r].append({"start": int(start[i] - shift[r]), "end": int(end[i] - shift[r]), "p": float(p[i])})
                cols.append(pa.array(per, pa.list_(pa.struct([("start", pa.int64()), ("end", pa.int64()), ("p", pa.float64())]))))
            yield pa.RecordBatch.from_arrays(cols, names=schema.names)

    return df.select(*keep, F.col(text).alias("_text")).mapInArrow(run, schema)
