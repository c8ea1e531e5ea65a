"""Toxicity scores: gradient-boosted trees over dense features, calibrated by isotonic regression.

Fitting reads a bounded sample of ``sample`` labelled training rows (hash order of the id). From
it come the lexicon (words, and word beginnings of four to six letters, whose document frequency
among toxic texts is far above that among others by a log-likelihood ratio), the trees and, on
rows kept apart, the calibration. Scoring reads every whole text.

Features: lexicon densities (words, beginnings, fixed list), hits within five words of a
second-person pronoun, hits shared in capitals, obfuscated hits (digits or signs for
letters, signs between them, letters drawn out),
rates of capitals, punctuation, exclamation marks, digits, signs and repeated letters, lengths.

Edge cases: null and empty texts get the features of an empty text and a defined score; without
any labelled row every score is 0.5 lowered to the prior of an empty sample; a repeated doc_id is
scored row by row and learned from once; rows with a null id are scored and never learned from;
labels repeated with different values for one id count as toxic if any is.
"""

from __future__ import annotations

import math

import numpy as np
import regex
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .boost import Boosted, Isotonic
from .common import blocks, ship_package, training_row, worker

#: Common insults, and second-person pronouns in four languages.
INSULTS = frozenset("idiot moron stupid loser scum trash clown pathetic worthless disgusting imbecile dumb dumbass bastard bitch asshole fuck shit whore slut cretin idiota imbécil estúpido basura asqueroso puta mierda crétin stupide ordure dégoûtant connard salope merde dummkopf arschloch scheiße abschaum widerlich".split())
SECOND = frozenset("you your yours yourself u ur du dich dir dein deine ihr euch tu toi te ton ta vous votre vos tú ti usted ustedes vosotros tus vuestro".split())
_WORD = regex.compile(r"[\p{L}\p{M}]+")
_MIXED = regex.compile(r"(?<![\p{L}\p{N}])\p{L}*+[0-9@$!|*.\-_]++[\p{L}\p{N}][\p{L}\p{N}@$!|*.\-_]{0,22}")
_REPEAT = regex.compile(r"(\p{L})\1\1+")
#: Signs that stand for letters; 1 for either of two.
_LEET = (str.maketrans("013457@$!|*.-_", "oleastasil    "), str.maketrans("013457@$!|*.-_", "oieastasii    "))
FEATURES = 19


def terms(text: str) -> set[str]:
    """Distinct lower-case words, and their beginnings of four to six letters marked with ``^``."""
    words = set(_WORD.findall(text.lower()))
    return words | {f"^{w[:k]}" for w in words for k in (4, 5, 6) if len(w) > k}


def lexicon(texts: list[str], toxic: list[int], least: float = 24.0, lift: float = 4.0, most: int = 5000) -> dict[str, float]:
    """Terms tied to the toxic class, with their log-likelihood ratio."""
    n1 = sum(toxic)
    n0 = len(toxic) - n1
    if not n1 or not n0:
        return {}
    with_term: list[dict[str, int]] = [{}, {}]
    for t, y in zip(texts, toxic, strict=True):
        count = with_term[y]
        for w in terms(t):
            count[w] = count.get(w, 0) + 1
    out = {}
    for w, a in with_term[1].items():
        b = with_term[0].get(w, 0)
        if a < 4 or a / n1 < lift * (b + 0.5) / n0:
            continue
        p, total = n1 / (n0 + n1), a + b
        g = 2 * (a * math.log(a / (total * p)) + (b * math.log(b / (total * (1 - p))) if b else 0))
        if g >= least:
            out[w] = g
    return dict(sorted(out.items(), key=lambda x: (-x[1], x[0]))[:most])


class Hits:
    """Lexicon lookup of a word, remembered: bit 0 learned word, bit 1 learned beginning, bit 2 fixed list."""

    def __init__(self, learned, most: int = 1 << 18):
        self.learned, self.most, self.seen = learned, most, {}

    def __call__(self, w: str) -> int:
        x = self.seen.get(w)
        if x is None:
            low = w.lower()
            x = (low in self.learned) + 2 * any(f"^{low[:k]}" in self.learned for k in (4, 5, 6) if len(low) > k) + 4 * (low in INSULTS)
            x += 8 * (low in SECOND)
            if len(self.seen) >= self.most:
                self.seen.clear()
            self.seen[w] = x
        return x


#: Bytes of the signs that may stand for letters or between them, and bytes that a letter may begin with.
_SIGN, _LETTER = np.zeros(256, bool), np.zeros(256, bool)
_SIGN[list(b"0123456789@$!|*.-_")] = True
_LETTER[list(range(65, 91)) + list(range(97, 123)) + list(range(128, 256))] = True


def signed(raw: bytes) -> bool:
    """Is a sign anywhere followed by a letter, as in all that the pattern of disguised words matches?"""
    b = np.frombuffer(raw, np.uint8)
    return bool((_SIGN[b[:-1]] & _LETTER[b[1:]]).any())


def tripled(raw: bytes) -> bool:
    """May a letter stand three times in a row? Bytes that return after 1 to 4 places (the lengths of a letter), twice."""
    b = np.frombuffer(raw, np.uint8)
    for lag in (1, 2, 3, 4):
        if len(b) > 2 * lag:
            same = (b[: -2 * lag] == b[lag:-lag]) & (b[lag:-lag] == b[2 * lag :])
            if (same & (_LETTER[b[: -2 * lag]] if lag == 1 else b[: -2 * lag] >= 0xC0)).any():
                return True
    return False


def features(text: str, hits: Hits) -> list[float]:
    words = _WORD.findall(text)
    n, chars = len(words) or 1, len(text) or 1
    marks = [hits(w) for w in words]
    found = [i for i, m in enumerate(marks) if m & 7]
    person = [i for i, m in enumerate(marks) if m & 8] if found else []
    near = 0
    if person:
        p = np.array(person)
        k = np.searchsorted(p, found)
        gap = np.minimum(np.abs(p[np.minimum(k, len(p) - 1)] - found), np.abs(p[np.maximum(k - 1, 0)] - found))
        near = int((gap <= 5).sum())
    hidden, raw = 0, text.encode("utf-8", "replace")
    for m in _MIXED.findall(text) if signed(raw) else ():
        plain = [w for t in _LEET for w in _WORD.findall(m.lower().rstrip("!|").translate(t).replace(" ", ""))]
        hidden += any(hits(w) & 5 for w in plain) and not any(hits(w) & 5 for w in _WORD.findall(m))
    long = [w for w in words if _REPEAT.search(w)] if tripled(raw) else []
    for w in long:  # letters drawn out: as one, or as a double
        hidden += not hits(w) & 5 and any(hits(_REPEAT.sub(by, w)) & 5 for by in (r"\1", r"\1\1"))
    count = np.bincount(np.frombuffer(raw, np.uint8), minlength=256)
    size = len(raw) or 1
    caps = sum(1 for i in found if len(words[i]) > 1 and words[i].isupper())
    word_hits, start_hits, fixed = (sum(1 for i in found if marks[i] & b) for b in (1, 2, 4))
    punct = int(count[[33, 34, 39, 40, 41, 44, 45, 46, 58, 59, 63]].sum())
    return [len(found) / n, math.log1p(len(found)), word_hits / n, start_hits / n, fixed / n, math.log1p(word_hits), math.log1p(start_hits), math.log1p(fixed), near / n, math.log1p(near), caps / n, math.log1p(hidden),
            int(count[65:91].sum()) / size, punct / size, int(count[33]) / size, int(count[48:58].sum()) / size, int(count[[35, 36, 37, 38, 42, 64, 94, 124, 126]].sum()) / size, sum(len(_REPEAT.findall(w)) for w in long) / n, math.log1p(len(words))]


class Model:
    def __init__(self, learned: dict[str, float], trees: Boosted, level: Isotonic):
        self.learned, self.trees, self.level, self.hits = learned, trees, level, None

    def __getstate__(self):
        return (self.learned, self.trees, self.level)

    def __setstate__(self, state):
        self.learned, self.trees, self.level = state
        self.hits = None

    def forget(self) -> None:
        """Drop the remembered words."""
        self.hits = None

    def __call__(self, texts: list[str]) -> np.ndarray:
        if self.hits is None:
            self.hits = Hits(self.learned)
        if not texts:
            return np.zeros(0)
        return self.level.predict(self.trees.score(np.array([features(t, self.hits) for t in texts])))


def fit(texts: list[str], toxic: list[int], folds: int = 3) -> Model:
    """Fit lexicon and trees on all rows (given in hash order). The calibration sees only scores of rows that their
    own lexicon and trees haven't seen: each fold is scored by a fit on the others."""
    y = np.array(toxic, int)
    part = np.arange(len(y)) % folds

    def base(rows: np.ndarray) -> tuple[dict, Boosted, Hits]:
        words = lexicon([texts[k] for k in rows], y[rows].tolist())
        hits = Hits(words)
        return words, Boosted().fit(table(rows, hits), y[rows]), hits

    def table(rows: np.ndarray, hits: Hits) -> np.ndarray:
        return np.array([features(texts[k], hits) for k in rows]).reshape(len(rows), FEATURES)

    apart = np.zeros(len(y))
    if len(y) and all(y[part == k].sum() >= 5 for k in range(folds)):
        for k in range(folds):
            _, trees, hits = base(np.flatnonzero(part != k))
            here = np.flatnonzero(part == k)
            apart[here] = trees.score(table(here, hits))
        words, trees, _ = base(np.arange(len(y)))
    else:  # too few toxic rows to hold any apart
        words, trees, hits = base(np.arange(len(y)))
        apart = trees.score(table(np.arange(len(y)), hits)) if len(y) else apart
    return Model(words, trees, Isotonic().fit(apart, y))


def labelled_sample(docs: DataFrame, labels: DataFrame, label: str, sample: int, modulus: int = 5, held: int = 0, most_bytes: int = 64 << 20):
    """Training rows ``(text, label)`` in hash order of the id: at most ``sample`` ids, one text each (the least of a
    repeated id), and as many as fit in ``most_bytes`` of text. Ids are taken first, texts for those only; both
    bounds hold in the plan, before anything reaches the driver."""
    known = labels.select(F.col("doc_id").cast("long").alias("doc_id"), F.col(label).cast("int").alias("y")).where("doc_id is not null and y is not null")
    known = known.where(training_row(F.col("doc_id"), modulus, held)).groupBy("doc_id").agg(F.max("y").alias("y")).orderBy(F.xxhash64("doc_id"), "doc_id").limit(sample)
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce(F.col("text").cast("string"), F.lit("")).alias("text")).join(F.broadcast(known), "doc_id")
    once = rows.groupBy("doc_id").agg(F.min("text").alias("text"), F.max("y").alias("y")).withColumn("h", F.xxhash64("doc_id"))
    held_bytes = F.sum(F.octet_length("text")).over(Window.orderBy("h", "doc_id").rowsBetween(Window.unboundedPreceding, 0))  # over the sample only
    got = once.withColumn("held", held_bytes).where(F.col("held") <= most_bytes).select("text", "y", "h", "doc_id").collect()
    got.sort(key=lambda r: (r.h, r.doc_id))
    return [r.text for r in got], [int(r.y > 0) for r in got]


def train(docs: DataFrame, labels: DataFrame, sample: int = 6000) -> Model:
    return fit(*labelled_sample(docs, labels, "toxic", sample))


def score(docs: DataFrame, model: Model, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``(doc_id, score)`` for every row."""
    return score_texts(docs, model, id_col, text_col)


def score_texts(docs: DataFrame, model, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Apply a model ``list of texts -> scores`` to every row; the model is broadcast once."""
    spark = docs.sparkSession
    ship_package(spark)
    held = spark.sparkContext.broadcast(model)  # bounded: a lexicon, trees or dictionaries of fixed size

    def run(batches):
        import pyarrow as pa

        for whole in batches:
            for batch in blocks(whole, 4 << 20):
                texts = [t or "" for t in batch.column(1).to_pylist()]
                yield pa.RecordBatch.from_arrays([batch.column(0).cast(pa.int64()), pa.array(held.value(texts), pa.float64())], names=["doc_id", "score"])

    return docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string").alias("text")).mapInArrow(worker(run, "scores", lambda: held.value.forget()), "doc_id long, score double")


def drop_toxic(docs: DataFrame, labels: DataFrame, threshold: float = 0.5, sample: int = 6000) -> DataFrame:
    """Documents whose score stays below the threshold, all columns kept; texts are scored in place, without a join."""
    return keep_where(docs, train(docs, labels, sample), lambda s: s < threshold)


def keep_where(docs: DataFrame, model, accept) -> DataFrame:
    """Rows whose text's score is accepted, filtered inside the scan (no shuffle)."""
    spark = docs.sparkSession
    ship_package(spark)
    held = spark.sparkContext.broadcast(model)
    at = docs.columns.index("text")

    def run(batches):
        import pyarrow as pa

        for whole in batches:
            for batch in blocks(whole, 4 << 20, at):
                good = accept(held.value([t or "" for t in batch.column(at).to_pylist()]))
                yield batch.filter(pa.array(good, pa.bool_()))

    return docs.mapInArrow(worker(run, "scores", lambda: held.value.forget()), docs.schema)
