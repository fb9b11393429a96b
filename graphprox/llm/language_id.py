"""Language identification of mixed text: scripts narrow the candidates, then Viterbi over word scores labels spans.

A word's score for a language is the log likelihood of its byte trigrams; the model counts them in the labelled
training rows. A language is a candidate for a word only if the training rows show it in the word's script.
Each change of language along the words costs a penalty, so a stray word does not start a span.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ._chains import viterbi
from ._text import _LOWER, blocks, runs, separated
from .bpe import LETTER, char_classes, code_points

#: First code points of script ranges, and the script that begins there.
SCRIPTS = [(0, "latin"), (0x370, "greek"), (0x400, "cyrillic"), (0x530, "armenian"), (0x590, "hebrew"), (0x600, "arabic"), (0x900, "indic"), (0xE00, "thai"), (0xE80, "other"), (0x1100, "hangul"), (0x1200, "other"), (0x1E00, "latin"), (0x1F00, "greek"), (0x2000, "other"), (0x2C60, "latin"), (0x2C80, "other"), (0x3040, "kana"), (0x3100, "other"), (0x3400, "han"), (0xA000, "other"), (0xAC00, "hangul"), (0xD7B0, "other"), (0xF900, "han"), (0xFB00, "latin"), (0xFB1D, "hebrew"), (0xFB50, "arabic"), (0xFE00, "other"), (0xFF21, "latin"), (0xFF5B, "other"), (0xFF66, "kana"), (0xFFA0, "other"), (0x20000, "han")]
SCRIPT_NAMES = sorted({s for _, s in SCRIPTS})
BUCKETS = 1 << 16
#: Labelled rows for training, for each language.
TRAINING_ROWS = 3000
PENALTY = 8.0


def letter_words(data: np.ndarray, offs: np.ndarray):
    """(lower-case separated bytes with blanks for all but letters, word starts, ends, first word of each row, script of each word)."""
    flat, at = separated(data, offs)
    where, points = code_points(flat)
    letter = char_classes()[points] == LETTER
    size = np.diff(np.concatenate([where, [len(flat)]]))
    mask = np.repeat(letter, size)
    start, end = runs(mask)
    flat = np.where(mask, _LOWER[flat], 32).astype(np.uint8)
    begins = np.searchsorted(where, start)
    bounds = np.array([a for a, _ in SCRIPTS], np.uint32)
    of = np.array([SCRIPT_NAMES.index(s) for _, s in SCRIPTS], np.uint8)
    script = of[np.searchsorted(bounds, points[begins], "right") - 1]
    return flat, start, end, np.searchsorted(start, at), script


def trigrams(flat: np.ndarray) -> np.ndarray:
    """Bucket of the trigram around each byte (the first and last bytes of ``flat`` are blanks)."""
    x = flat.astype(np.uint32)
    code = np.zeros(len(x), np.uint32)
    code[1:-1] = x[:-2] << 16 | x[1:-1] << 8 | x[2:]
    code *= np.uint32(2654435761)
    return code >> np.uint32(16)


class Model:
    """Trigram log likelihoods, centred over the languages, and the languages seen in each script."""

    def __init__(self, languages: list[str], counts: np.ndarray, scripts: np.ndarray, share: float = 0.001):
        self.languages = languages
        p = (counts + 0.5) / (counts.sum(1, keepdims=True) + 0.5 * BUCKETS)
        self.table = np.log(p).astype(np.float32)
        self.seen = scripts >= np.maximum(1, share * scripts.sum(1, keepdims=True))
        self.usual = int(counts.sum(1).argmax()) if len(languages) else 0

    def words(self, data: np.ndarray, offs: np.ndarray):
        flat, start, end, first, script = letter_words(data, offs)
        code = trigrams(flat)
        scores = np.empty((len(start), len(self.languages)))
        for k in range(len(self.languages)):
            total = np.concatenate([[0.0], np.cumsum(np.where(flat == 32, 0, self.table[k][code]), dtype=np.float64)])
            scores[:, k] = total[end] - total[start]
        scores -= scores.max(1, keepdims=True)
        np.maximum(scores, -20.0, out=scores)  # one word alone cannot say more than this
        allowed = self.seen[:, script].T
        scores = np.where(allowed, scores, np.where(allowed.any(1, keepdims=True), -20.0, 0.0))
        return flat, start, end, first, scores

    def label(self, data: np.ndarray, offs: np.ndarray):
        """(word starts, ends and labels, first word of each row, letter bytes of each row and language); offsets in the row's separated bytes."""
        flat, start, end, first, scores = self.words(data, offs)
        rows, k = len(offs) - 1, len(self.languages)
        label = viterbi(scores, first, PENALTY) if len(start) else np.zeros(0, np.uint8)
        row = np.repeat(np.arange(rows), np.diff(first))
        known = (scores < 0).any(1)
        mass = np.bincount(row * k + label, weights=(end - start) * np.where(known, 1.0, 1e-9), minlength=rows * k).reshape(rows, k)
        return start, end, label, row, first, mass


def train(df: DataFrame, text: str = "text", lang: str = "lang", rows_per_language: int = TRAINING_ROWS) -> Model:
    """Fit on labelled rows: all of a language, or a hash sample of about ``rows_per_language`` rows where it has more.

    Rows without a language are left out. The counts are summed on the executors; the driver gets one sum for each
    language and bucket or script.
    """
    rows = df.where(F.col(lang).isNotNull()).select(F.col(lang).cast("string").alias("lang"), F.col(text).alias("text"), F.xxhash64(F.lit(17), text).alias("h"))
    sizes = {r[0]: r[1] for r in df.where(F.col(lang).isNotNull()).groupBy(F.col(lang).cast("string")).count().collect()}
    languages = sorted(sizes)
    if not languages:
        return Model(["und"], np.zeros((1, BUCKETS)), np.zeros((1, len(SCRIPT_NAMES))))
    share = F.lit(1_000_000)
    for name, n in sizes.items():
        share = F.when(F.col("lang") == name, F.lit(min(1_000_000, rows_per_language * 1_000_000 // n))).otherwise(share)
    sample = rows.where(F.pmod("h", F.lit(1_000_000)) < share).select("lang", "text")

    def count(batches):
        sums = {name: np.zeros(BUCKETS + len(SCRIPT_NAMES), np.int64) for name in languages}
        for part, data, offs in blocks(batches):
            flat, start, end, first, script = letter_words(data, offs)
            code = trigrams(flat).astype(np.int64)
            word_row = np.repeat(np.arange(len(offs) - 1), np.diff(first))
            of = np.array([languages.index(x) for x in part.column(0).to_pylist()])
            in_word = flat != 32
            byte_row = np.repeat(word_row, end - start)
            codes = code[in_word]
            for k, name in enumerate(languages):
                sums[name][:BUCKETS] += np.bincount(codes[of[byte_row] == k], minlength=BUCKETS)
                sums[name][BUCKETS:] += np.bincount(script[of[word_row] == k], minlength=len(SCRIPT_NAMES))
        for name, s in sums.items():
            at = np.flatnonzero(s)
            yield pa.RecordBatch.from_arrays([pa.array([name] * len(at), pa.string()), pa.array(at, pa.int32()), pa.array(s[at])], names=["lang", "slot", "n"])

    sums = sample.mapInArrow(count, "lang string, slot int, n bigint").groupBy("lang", "slot").agg(F.sum("n").alias("n")).toArrow()
    table = np.zeros((len(languages), BUCKETS + len(SCRIPT_NAMES)))
    which = {name: k for k, name in enumerate(languages)}
    table[[which[x] for x in sums.column("lang").to_pylist()], sums.column("slot").to_numpy()] = sums.column("n").to_numpy()
    return Model(languages, table[:, :BUCKETS], table[:, BUCKETS:])


def predict(df: DataFrame, model: Model, text: str = "text", keep: tuple[str, ...] = ("doc_id",), spans: bool = False) -> DataFrame:
    """``keep`` columns, ``lang_pred``, ``score`` (share of the letters in spans of that language) and with ``spans`` a list of (start, end, lang) in bytes.

    A null or empty text, or one without letters, gives ``und`` and 0. Ties go to the language first in the alphabet.
    One row out for each row in; other columns are dropped.
    """
    held = df.sparkSession.sparkContext.broadcast(model)
    span = T.ArrayType(T.StructType([T.StructField("start", T.LongType()), T.StructField("end", T.LongType()), T.StructField("lang", T.StringType())]))
    extra = [T.StructField("spans", span)] if spans else []
    schema = T.StructType([*[df.schema[c] for c in keep], T.StructField("lang_pred", T.StringType()), T.StructField("score", T.DoubleType()), *extra])

    def run(batches):
        m = held.value
        names = np.array(m.languages, object)
        for part, data, offs in blocks(batches, "_text"):
            start, end, label, row, first, mass = m.label(data, offs)
            total = mass.sum(1)
            pick = mass.argmax(1)
            score = np.where(total > 0, mass[np.arange(len(pick)), pick] / np.maximum(total, 1e-12), 0.0)
            none = np.diff(first) == 0
            lang = np.where(none, "und", names[pick])
            cols = [*part.columns[:-1], pa.array(lang.tolist(), pa.string()), pa.array(np.where(none, 0.0, np.minimum(score, 1.0)))]
            if spans:
                change = np.ones(len(label), bool)
                change[1:] = (label[1:] != label[:-1]) | (row[1:] != row[:-1])
                a = np.flatnonzero(change)
                z = np.append(a[1:], len(label))[: len(a)] - 1
                shift = offs[row[a]] + row[a] + 1
                per = [[] for _ in range(len(offs) - 1)]
                for r, x, y, k in zip(row[a].tolist(), (start[a] - shift).tolist(), (end[z] - shift).tolist(), label[a].tolist()):
                    per[r].append({"start": x, "end": y, "lang": m.languages[k]})
                cols.append(pa.array(per, pa.list_(pa.struct([("start", pa.int64()), ("end", pa.int64()), ("lang", pa.string())]))))
            yield pa.RecordBatch.from_arrays(cols, names=schema.names)

    return df.select(*keep, F.col(text).alias("_text")).mapInArrow(run, schema)
