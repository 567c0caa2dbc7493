"""Language identification by hierarchical discrimination.

Texts become hashed counts of byte trigrams (letters only, A-Z as a-z). Linear support vector machines first
choose the language family, one against the rest; inside the family, one machine for each pair of languages
votes. The machines are trained on the driver on a bounded sample: about ``per_language`` labelled documents
of each language, chosen by a hash of their ids. All documents are classified, on their whole texts.

Defined cases: a text that is null or has no letter is ``und`` with score 0; null labels are not learned; with a
single learned language every text gets it; with none, every text is ``und``; rows are judged one by one, so repeated
rows and equal texts get equal answers; of families or languages that tie the first by code point is taken; an empty
table gives no rows.
"""

from __future__ import annotations

from itertools import combinations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from . import common
from . import text as tx

FEATURES = 2048

# Families of languages by ISO 639-1 code; a code that is not here is a family of its own.
FAMILIES = {
    "germanic": "en de nl sv da no nb nn is af fy lb yi".split(),
    "romance": "fr es it pt ro ca gl oc la".split(),
    "slavic": "ru uk be pl cs sk sl hr sr bs bg mk".split(),
    "uralic": "fi et hu".split(),
    "baltic": "lt lv".split(),
    "celtic": "ga cy gd br".split(),
    "turkic": "tr az kk uz tk ky tt".split(),
    "indo-aryan": "hi ur bn mr gu pa ne si".split(),
    "dravidian": "ta te kn ml".split(),
    "semitic": "ar he mt am".split(),
    "austronesian": "id ms tl jv mg".split(),
    "sinitic": ["zh"],
    "japonic": ["ja"],
    "koreanic": ["ko"],
}


def family(lang: str) -> str:
    code = lang.lower().split("-")[0]
    return next((f for f, codes in FAMILIES.items() if code in codes), f"own:{lang}")


def vectors(data: np.ndarray, off: np.ndarray, features: int = FEATURES) -> tuple[np.ndarray, np.ndarray]:
    """Unit vectors of trigram counts of each text, and which texts have a letter."""
    rng = np.random.Generator(np.random.PCG64(5))
    b = np.arange(256)
    ascii_letter = ((b >= 65) & (b <= 90)) | ((b >= 97) & (b <= 122))
    shape = np.where((b >= 65) & (b <= 90), b + 32, np.where(ascii_letter | (b >= 128), b, 32))
    luts = [rng.integers(0, features, 256).astype(np.uint32)[shape] for _ in range(3)]
    n = len(off) - 1
    if len(data) >= 3:
        h = luts[0][data[:-2]] ^ luts[1][data[1:-1]] ^ luts[2][data[2:]]
        ok = tx.rows_of(off, 3)
        row = np.repeat(np.arange(n), np.diff(off))[: len(h)]
        x = np.bincount((row * features + h)[ok], minlength=n * features)[: n * features].reshape(n, features).astype(np.float32)
    else:
        x = np.zeros((n, features), np.float32)
    x = np.log1p(x)
    x /= np.maximum(np.linalg.norm(x, axis=1, keepdims=True), 1e-9)
    total = np.concatenate([[0], np.cumsum(ascii_letter[data])])
    lettered = total[off[1:]] > total[off[:-1]]
    for d in np.flatnonzero(~lettered).tolist():
        lettered[d] = any(c.isalpha() for c in data[off[d] : off[d + 1]].tobytes().decode("utf-8", "replace"))
    return x, lettered


def train_svm(x: np.ndarray, y: np.ndarray, penalty: float = 1e-4, rounds: int = 150) -> np.ndarray:
    """Squared-hinge linear SVMs, one for each column of y (+1, -1; 0 leaves a row out), by accelerated
    gradient steps. x are unit vectors; a constant is added."""
    x = np.hstack([x, np.ones((len(x), 1), np.float32)])
    use = np.abs(y)
    n = np.maximum(use.sum(0), 1)
    w = v = np.zeros((x.shape[1], y.shape[1]), np.float32)
    step = 1.0 / (4.0 + penalty)
    for k in range(rounds):
        slack = np.maximum(0, 1 - y * (x @ v)) * use
        g = penalty * v - 2 * (x.T @ (slack * y)) / n
        new = v - step * g
        v = new + (k / (k + 3)) * (new - w)
        w = new
    return w


class Model:
    def __init__(self, x: np.ndarray, langs: list[str]):
        self.langs = sorted(set(langs))
        fam = [family(v) for v in self.langs]
        self.families = sorted(set(fam))
        self.family_of = np.array([self.families.index(f) for f in fam], int)
        lab = np.array([self.langs.index(v) for v in langs], int)
        self.pairs = [(a, b) for a, b in combinations(range(len(self.langs)), 2) if fam[a] == fam[b]]
        cols = [np.where(self.family_of[lab] == i, 1, -1) for i in range(len(self.families))] if len(self.families) > 1 else []
        cols += [np.where(lab == a, 1, np.where(lab == b, -1, 0)) for a, b in self.pairs]
        self.w = train_svm(x, np.stack(cols, 1).astype(np.float32)) if cols else None

    def predict(self, x: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Language numbers and scores."""
        n, nf = len(x), len(self.families)
        if self.w is None:
            return np.zeros(n, int), np.ones(n)
        m = x @ self.w[:-1] + self.w[-1]
        sure = lambda z: 1 / (1 + np.exp(-np.clip(3.0 * z, -50, 50)))
        if nf > 1:
            by_family = m[:, :nf]
            fam = by_family.argmax(1)
            top = np.sort(by_family, 1)
            score, m = sure(top[:, -1] - top[:, -2]), m[:, nf:]
        else:
            fam, score = np.zeros(n, int), np.ones(n)
        votes = np.zeros((n, len(self.langs)))
        for k, (a, b) in enumerate(self.pairs):
            win = m[:, k] > 0
            soft = sure(m[:, k])
            votes[:, a] += win + 1e-3 * soft
            votes[:, b] += ~win + 1e-3 * (1 - soft)
        votes[fam[:, None] != self.family_of[None, :]] = -1
        lang = votes.argmax(1)
        for k, (a, b) in enumerate(self.pairs):
            mine, other = lang == a, lang == b
            score = np.where(mine, np.minimum(score, sure(m[:, k])), np.where(other, np.minimum(score, 1 - sure(m[:, k])), score))
        return lang, score


def sample(docs: DataFrame, per_language: int) -> tuple[np.ndarray, list[str]]:
    """Vectors and labels of about ``per_language`` documents of each language (doc_id, text, lang)."""
    known = docs.where("lang is not null and text is not null")
    counts = known.groupBy("lang").count().collect()
    rate = F.lit(0.0)
    for r in counts:
        rate = F.when(F.col("lang") == r["lang"], F.lit(min(1.0, per_language / r["count"]))).otherwise(rate)
    u = F.pmod(F.xxhash64(F.col("doc_id"), F.lit(11)), F.lit(1 << 30)) / float(1 << 30)

    def run(batches):
        for batch in batches:
            for lo, hi, data, off in tx.blocks(batch.column(1)):
                x, ok = vectors(data, off)
                keep = np.flatnonzero(ok)
                yield pa.RecordBatch.from_arrays([batch.column(0).slice(lo, hi - lo).take(pa.array(keep)), pa.array([r.astype(np.float16).tobytes() for r in x[keep]], pa.binary())], names=["lang", "x"])

    rows = common.map_arrow(known.where(u < rate).select("lang", "text"), run, "lang string, x binary").toArrow()
    x = np.array([np.frombuffer(v, np.float16) for v in rows["x"].to_pylist()], np.float32).reshape(rows.num_rows, FEATURES)
    return x, rows["lang"].to_pylist()


def identify(docs: DataFrame, learn_from: Column, keep: list[str], per_language: int = 600) -> DataFrame:
    """The columns ``keep`` with lang_pred and score. Learns from the rows where ``learn_from`` holds."""
    x, langs = sample(docs.where(learn_from).select("doc_id", "text", "lang"), per_language)
    # rows come in any order; training sees them in the order of their labels and vectors
    order = sorted(range(len(langs)), key=lambda i: (langs[i], x[i].tobytes()))
    shared = common.send(docs.sparkSession, Model(x[order], [langs[i] for i in order]) if langs else None)
    rows = docs.select(*keep, "text")
    schema = T.StructType([*(rows.schema[c] for c in keep), T.StructField("lang_pred", T.StringType()), T.StructField("score", T.DoubleType())])

    def run(batches, m=len(keep), names=[*keep, "lang_pred", "score"]):
        model = common.received(shared)
        for batch in batches:
            for lo, hi, data, off in tx.blocks(batch.column(m)):
                pred, score = np.full(hi - lo, "und", object), np.zeros(hi - lo)
                if model is not None:
                    v, ok = vectors(data, off)
                    at = np.flatnonzero(ok)
                    lang, s = model.predict(v[at])
                    pred[at], score[at] = np.array(model.langs, object)[lang], s
                yield pa.RecordBatch.from_arrays([*(batch.column(i).slice(lo, hi - lo) for i in range(m)), pa.array(pred, pa.string()), pa.array(score, pa.float64())], names=names)

    return common.map_arrow(rows, run, schema)


def report(docs: DataFrame) -> DataFrame:
    """One row for each document; documents whose crc32(doc_id) mod 4 is 2 are held out."""
    held = F.coalesce(F.crc32(F.col("doc_id").cast("string")) % 4 == 2, F.lit(False))
    rows = docs.select("doc_id", "text", "lang").withColumn("held_out", held)
    return identify(rows, ~F.col("held_out"), ["doc_id", "held_out"]).select(F.col("doc_id").cast("long").alias("doc_id"), "held_out", "lang_pred", "score")
