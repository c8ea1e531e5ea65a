"""Language identification by words first, backing off to shorter and shorter character n-grams.

Per language, relative frequencies of lower-case words and of n-grams (lengths 6 down to 1, with
word borders as spaces) are kept as negative base-10 logarithms. A word that any language knows is
scored by the word table; otherwise by the longest n-grams that any language knows, averaged over
the word's n-grams; a language that lacks an entry pays ``penalty``. The text's score for a
language is the mean over its words; the least wins, ties go to the first language in order.

Fitting reads at most ``sample`` training rows (hash order of the id); prediction reads every
whole text. Edge cases: null texts and texts without a letter give ``und`` and score 0; without
training rows every text gives ``und``; a word known to no table counts the penalty everywhere;
rows with a null id are predicted and never learned from; of a repeated id one row is learned from.
"""

from __future__ import annotations

import math
from collections import Counter

import numpy as np
import regex
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import blocks, ship_package, training_row, worker

_WORD = regex.compile(r"[\p{L}\p{M}]+")
LONGEST = 6


class Model:
    def __init__(self, langs: list[str], words: dict[str, list[float]], grams: list[dict[str, list[float]]], penalty: float):
        self.langs, self.words, self.grams, self.penalty = langs, words, grams, penalty
        self._start()

    def __getstate__(self):
        return (self.langs, self.words, self.grams, self.penalty)

    def __setstate__(self, state):
        self.langs, self.words, self.grams, self.penalty = state
        self._start()

    def _start(self) -> None:
        self.index: dict[str, int] = {}
        self.table = np.zeros((1024, max(len(self.langs), 1)))

    def word_scores(self, w: str) -> list[float]:
        """Negative log frequency of a lower-case word per language."""
        if (own := self.words.get(w)) is not None:
            return own
        padded = f" {w} "
        for n in range(min(LONGEST, len(padded)), 0, -1):
            known = self.grams[n - 1]
            rows = [g for i in range(len(padded) - n + 1) if (g := known.get(padded[i : i + n])) is not None]
            if rows:
                return np.mean(rows, axis=0).tolist()
        return [self.penalty] * len(self.langs)

    def _slot(self, w: str) -> int:
        k = self.index[w] = len(self.index)
        if k >= len(self.table):
            self.table = np.concatenate([self.table, np.zeros_like(self.table)])
        self.table[k] = self.word_scores(w)
        return k

    def predict(self, texts: list[str | None]) -> tuple[list[str], list[float]]:
        out, score = [], []
        for t in texts:
            words = _WORD.findall(t.lower()) if t else []
            if not words or not self.langs:
                out.append("und")
                score.append(0.0)
                continue
            if len(self.index) > 1 << 20:
                self._start()
            get, slot = self.index.get, self._slot
            at = np.fromiter((k if (k := get(w)) is not None else slot(w) for w in words), np.int64, len(words))
            mean = self.table[at].mean(axis=0)
            best = int(mean.argmin())
            gap = (mean - mean[best]) * min(len(words), 10)
            out.append(self.langs[best])
            score.append(float(1 / np.power(10.0, -gap).sum()))
        return out, score


def fit(rows: list[tuple[str, str]], words_kept: int = 30_000, grams_kept: int = 20_000, penalty: float = 7.0) -> Model:
    """From ``(text, lang)`` rows: the most frequent words and n-grams per language (table sizes are model parameters)."""
    langs = sorted({lang for _, lang in rows})
    counts = {lang: Counter() for lang in langs}
    for text, lang in rows:
        counts[lang].update(_WORD.findall(text.lower()))
    def tables(per: list[Counter], keep: int) -> dict[str, list[float]]:
        out: dict[str, list[float]] = {}
        for k, c in enumerate(per):
            total = sum(c.values()) or 1
            for w, n in sorted(c.items(), key=lambda x: (-x[1], x[0]))[:keep]:
                out.setdefault(w, [penalty] * len(langs))[k] = min(penalty, -math.log10(n / total))
        return out

    grams = []
    for n in range(1, LONGEST + 1):
        per = []
        for lang in langs:
            c: Counter = Counter()
            for w, k in counts[lang].items():
                p = f" {w} "
                for i in range(len(p) - n + 1):
                    c[p[i : i + n]] += k
            per.append(c)
        grams.append(tables(per, grams_kept))
    return Model(langs, tables([counts[lang] for lang in langs], words_kept), grams, penalty)


def train(docs: DataFrame, sample: int = 3000, modulus: int = 4, held: int = 2, most_bytes: int = 64 << 20) -> Model:
    """Fit on training rows with a language: at most ``sample`` ids in hash order, one row each, and as many as fit in
    ``most_bytes`` of text. Ids are chosen first, texts fetched for those only; the bounds hold in the plan."""
    base = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"), F.col("lang").cast("string").alias("lang"))
    fine = base.where(F.col("doc_id").isNotNull() & F.col("lang").isNotNull() & training_row(F.col("doc_id"), modulus, held))
    ids = fine.select("doc_id").distinct().orderBy(F.xxhash64("doc_id"), "doc_id").limit(sample)
    once = fine.where("text is not null").join(F.broadcast(ids), "doc_id").groupBy("doc_id").agg(F.min(F.struct("text", "lang")).alias("row")).select("doc_id", "row.text", "row.lang")
    order = Window.orderBy(F.xxhash64("doc_id"), "doc_id").rowsBetween(Window.unboundedPreceding, 0)  # over the sample only
    got = once.withColumn("held", F.sum(F.octet_length("text")).over(order)).where(F.col("held") <= most_bytes).select("doc_id", "text", "lang").collect()
    return fit([(r.text, r.lang) for r in sorted(got, key=lambda r: (r.doc_id, r.text))])


def identify(docs: DataFrame, model: Model, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``(doc_id, lang_pred, score)`` for every row."""
    spark = docs.sparkSession
    ship_package(spark)
    held = spark.sparkContext.broadcast(model)  # tables of fixed size

    def run(batches):
        import pyarrow as pa

        for whole in batches:
            for batch in blocks(whole, 4 << 20):
                lang, score = held.value.predict(batch.column(1).to_pylist())
                yield pa.RecordBatch.from_arrays([batch.column(0).cast(pa.int64()), pa.array(lang, pa.string()), pa.array(score, pa.float64())], names=["doc_id", "lang_pred", "score"])

    return docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string").alias("text")).mapInArrow(worker(run, "langid", lambda: held.value._start()), "doc_id long, lang_pred string, score double")
