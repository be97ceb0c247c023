"""Language identification by error-correcting output codes over byte n-grams.

Every language gets a codeword; each bit of the code is a binary n-gram classifier that tells the languages coded 1 from
those coded 0. Their weights are log-odds of n-gram rates, taken from counts over the whole labelled training part (one distributed
pass; the counts per language are all that reaches the driver: languages x FEATURES numbers). A text's mean log-odds on each bit, in
units of the margin its classifier has between the languages, meets every codeword through a logistic loss; bits are
weighted by that margin. The nearest codeword wins. The score is the winner's share after a softmax of negative losses,
and a text is ambiguous if the runner-up is within AMBIGUOUS of it.

N-grams are the pairs and triples of bytes of the lower-cased text in which every byte outside letters is a blank;
runs of blanks count once. They are hashed to FEATURES cells.

Edge cases: a null text, or one without any letter, is 'und' with score 0; ties go to the language that sorts first; rows without a label
do not train; no labelled rows at all: everything is 'und'; repeated rows count as often as they occur; texts are read whole;
a null key counts as held in (its checksum is unknown); languages unseen in training cannot be predicted.
"""

from __future__ import annotations

import itertools

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ridsets.llm.textops import lowered, slices

PAIRS, TRIPLES = 1 << 11, 1 << 14
FEATURES = PAIRS + TRIPLES
SMOOTHING = 0.5
SHARPNESS = 4.0
AMBIGUOUS = 0.2
EXHAUSTIVE_UP_TO = 6

_LETTER = np.zeros(256, dtype=bool)
_LETTER[[*range(97, 123), *range(128, 256)]] = True


def fold(buf: np.ndarray, offsets: np.ndarray) -> np.ndarray:
    """Lower case for A-Z and for the Latin-1 letters, blanks for all bytes outside letters."""
    out = lowered(buf)
    if len(out) > 1:
        capital = np.flatnonzero((buf[:-1] == 0xC3) & (buf[1:] >= 0x80) & (buf[1:] <= 0x9E) & (buf[1:] != 0x97))
        out[capital + 1] += 0x20
    out[~_LETTER[out]] = 32
    return out


def features(buf: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Cells of all n-grams of some texts, and the row of each."""
    x = fold(buf, offsets).astype(np.uint32)
    n = len(x)
    if n < 2:
        return np.zeros(0, np.int64), np.zeros(0, np.int64)
    row = np.repeat(np.arange(len(offsets) - 1), np.diff(offsets))
    two = (x[:-1] << 8) | x[1:]
    keep = (row[:-1] == row[1:]) & (two != 0x2020)
    pair = ((two * np.uint32(0x9E3779B1)) >> np.uint32(21))[keep].astype(np.int64)
    rows = [row[:-1][keep]]
    cells = [pair]
    if n > 2:
        three = (two[:-1] << 8) | x[2:]
        keep = (row[:-2] == row[2:]) & ((three & 0xFFFF) != 0x2020) & ((three >> 8) != 0x2020)
        cells.append(((three * np.uint32(0x85EBCA6B)) >> np.uint32(18))[keep].astype(np.int64) + PAIRS)
        rows.append(row[:-2][keep])
    return np.concatenate(cells), np.concatenate(rows)


def has_letter(buf: np.ndarray, offsets: np.ndarray) -> np.ndarray:
    """Whether each text has a letter of any script."""
    ascii_letter = np.zeros(256, dtype=bool)
    ascii_letter[[*range(65, 91), *range(97, 123)]] = True
    sums = np.concatenate([[0], np.cumsum(ascii_letter[buf])])
    found = sums[offsets[1:]] > sums[offsets[:-1]]
    for i in np.flatnonzero(~found):
        part = buf[offsets[i] : offsets[i + 1]]
        if len(part) and part.max() >= 128:
            found[i] = any(c.isalpha() for c in part.tobytes().decode("utf-8", "ignore"))
    return found


def codewords(k: int, seed: int = 5) -> np.ndarray:
    """k codewords of +1 and -1: all distinct splits while there are few classes, else the most separated of random codes."""
    if k == 1:
        return np.ones((1, 1), dtype=np.int8)
    if k <= EXHAUSTIVE_UP_TO:
        columns = [c for c in itertools.product((1, -1), repeat=k) if c[0] == 1 and -1 in c]
        return np.array(columns, dtype=np.int8).T
    rng, best, apart = np.random.default_rng(seed), None, -1
    bits = int(np.ceil(10 * np.log2(k)))
    for _ in range(200):
        code = rng.choice(np.array([1, -1], dtype=np.int8), size=(k, bits))
        code[:, np.abs(code.sum(0)) == k] = np.where(np.arange(k) % 2, 1, -1)[:, None]
        gaps = (bits - code.astype(np.int32) @ code.T.astype(np.int32)) // 2
        least = int(gaps[~np.eye(k, dtype=bool)].min())
        if least > apart:
            best, apart = code, least
    return best


class CodeModel:
    """Codewords, classifier weights and margins from n-gram counts by language."""

    def __init__(self, counts: dict[str, np.ndarray]):
        self.languages = sorted(counts)
        if not self.languages:
            return
        rates = np.stack([counts[g] for g in self.languages]).astype(np.float64) + SMOOTHING
        rates /= rates.sum(1, keepdims=True)
        self.code = codewords(len(self.languages))
        weights = np.zeros((FEATURES, self.code.shape[1]))
        for b, column in enumerate(self.code.T):
            yes, no = column > 0, column < 0
            if yes.any() and no.any():
                weights[:, b] = np.log(rates[yes].mean(0)) - np.log(rates[no].mean(0))
        expected = rates @ weights  # mean log-odds of each language on each bit
        high = np.where(self.code > 0, expected, np.inf).min(0)
        low = np.where(self.code < 0, expected, -np.inf).max(0)
        high, low = np.where(np.isfinite(high), high, 1), np.where(np.isfinite(low), low, -1)
        self.centre = ((high + low) / 2).astype(np.float64)
        self.half = np.maximum((high - low) / 2, 1e-6)
        self.bit_weight = self.half / self.half.sum()
        self.weights = weights.astype(np.float32)

    def predict(self, buf: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Index of the language (-1: und), score, ambiguity."""
        n = len(offsets) - 1
        if not self.languages:
            return np.full(n, -1), np.zeros(n), np.ones(n, dtype=bool)
        cells, rows = features(buf, offsets)
        bits = self.weights.shape[1]
        sums = np.empty((n, bits))
        for b in range(bits):
            sums[:, b] = np.bincount(rows, weights=self.weights[:, b][cells], minlength=n)
        seen = np.maximum(np.bincount(rows, minlength=n), 1)[:, None]
        margins = SHARPNESS * (sums / seen - self.centre) / self.half
        z = margins[:, None, :] * self.code[None, :, :]
        loss = (np.logaddexp(0, -z) * self.bit_weight).sum(2)
        share = np.exp(-SHARPNESS * (loss - loss.min(1, keepdims=True)))
        share /= share.sum(1, keepdims=True)
        best = share.argmax(1)
        top = share[np.arange(n), best]
        second = np.partition(share, -2, axis=1)[:, -2] if share.shape[1] > 1 else np.zeros(n)
        known = has_letter(buf, offsets)
        return np.where(known, best, -1), np.where(known, top, 0.0), ~known | (top - second < AMBIGUOUS)


def train(rows: DataFrame, text_col: str, label_col: str) -> CodeModel:
    """Counts over all rows with a label."""

    def run(batches):
        sums: dict[str, np.ndarray] = {}
        for batch in batches:
            labels = np.array(batch.column(0).to_pylist(), dtype=object)
            for at, to, buf, offsets in slices(batch.column(1)):
                cells, own = features(buf, offsets)
                named = labels[at:to]
                for label in set(named):
                    mine = (named == label)[own]
                    sums[label] = sums.get(label, 0) + np.bincount(cells[mine], minlength=FEATURES)
        for label, total in sums.items():
            cells = np.flatnonzero(total)
            yield pa.RecordBatch.from_arrays([pa.array([label] * len(cells), pa.string()), pa.array(cells, pa.int32()), pa.array(total[cells], pa.int64())], ["label", "cell", "n"])

    labelled = rows.where(rows[label_col].isNotNull()).select(rows[label_col].cast("string"), rows[text_col])
    totals = labelled.mapInArrow(run, "label string, cell int, n long").groupBy("label", "cell").agg(F.sum("n").alias("n"))
    counts: dict[str, np.ndarray] = {}
    for label, cell, n in totals.collect():  # languages x FEATURES rows at most
        counts.setdefault(label, np.zeros(FEATURES, np.int64))[cell] = n
    return CodeModel(counts)


def predict(rows: DataFrame, text: Column, model: CodeModel, keep: list[Column], prefix: str = "") -> DataFrame:
    """`keep` columns with lang_pred, score and ambiguous, whose names get the prefix."""
    spark = rows.sparkSession
    shared = spark.sparkContext.broadcast(model)
    kept = rows.select(*keep, text.alias("__text"))
    names = kept.columns[:-1]
    schema = kept.select(*names, F.lit("").alias(f"{prefix}lang_pred"), F.lit(0.0).alias(f"{prefix}score"), F.lit(False).alias(f"{prefix}ambiguous")).schema

    def run(batches):
        model = shared.value
        tags = np.array([*model.languages, "und"], dtype=object)
        for batch in batches:
            best, top, unsure = [], [], []
            for _, _, buf, offsets in slices(batch.column(len(names))):
                a, b, c = model.predict(buf, offsets)
                best.append(a)
                top.append(b)
                unsure.append(c)
            if best:
                columns = [batch.column(i) for i in range(len(names))]
                yield pa.RecordBatch.from_arrays([*columns, pa.array(tags[np.concatenate(best)], pa.string()), pa.array(np.concatenate(top)), pa.array(np.concatenate(unsure))], schema.names)

    return kept.mapInArrow(run, schema)


def op9_output_code_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text", "lang")
    held_out = F.coalesce(F.crc32(F.col("doc_id").cast("string")) % 5 == 0, F.lit(False))
    model = train(docs.where(~held_out), "text", "lang")
    return predict(docs, F.col("text"), model, [F.col("doc_id"), held_out.alias("held_out")])


def identified(docs: DataFrame, label_col: str = "lang", key_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Pipeline stage: documents whose text has a recognisable language, with their own columns."""
    held_out = F.coalesce(F.crc32(F.col(key_col).cast("string")) % 5 == 0, F.lit(False))
    model = train(docs.where(~held_out), text_col, label_col)
    marked = predict(docs, F.col(text_col), model, [F.col(c) for c in docs.columns], "__")
    return marked.where("__lang_pred <> 'und'").select(*docs.columns)
