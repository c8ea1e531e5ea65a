"""Benchmark decontamination with spaced seeds.

A seed mask is a fixed pattern of compared and ignored word positions. Each mask hashes the
compared words at every position of the benchmark items and of the documents; equal hashes are
hits. Around a hit the two texts are laid on top of each other and compared word by word: a
document is contaminated by an item if some stretch of ``stretch`` aligned words (or the whole
item, if shorter) agrees in at least ``agree`` of them, so substituted words are tolerated.
The masks of an item cover every pattern of substitutions that this accepts (``masks_for``), so no
overlap is missed for want of a hit. Words are runs of letters and digits, lower-cased. Items under
``TOLERANT`` words must stand in the document whole and unchanged; those under ``least`` words are too
short to tell from chance and match nothing.

The benchmark side is held in every task while its seeds number at most ``most_seeds`` (checked by
count); a larger one is joined by hash, pairs made distinct, then verified.

Edge cases: null texts have no words and hit nothing; a row with a null id is judged by its text like
any other, but where documents are dropped and the benchmark is joined it stays; repeated rows give
repeated results; empty tables give no hits; columns of any other name pass through.
"""

from __future__ import annotations

import numpy as np
import regex
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import blocks, materialize, ship_package, worker

_WORD = regex.compile(r"[\p{L}\p{N}]+")
#: Seed masks, 1 for a compared word and 0 for an ignored one, by the length of the stretch and the words
#: that may differ in it. However these lie in the stretch, one of its masks fits between them at some position.
MASKS = {
    (13, 2): ("11101111", "1100110111", "11101001011"),
    (12, 2): ("110111", "11001011"),
    (11, 2): ("1101011", "1100111"),
    (10, 2): ("110111", "1101011", "1100111"),
    (9, 1): ("110111",),
    (8, 1): ("110111", "111011"),
}


#: Shortest item in which the operator lets words differ.
TOLERANT = 8


def masks_for(words: int, stretch: int, agree: float, tolerant: int = 0) -> tuple[str, ...]:
    """Masks that hit every accepted alignment with an item of so many words."""
    need = min(stretch, words)
    agree = agree if words >= tolerant else 1.0
    wrong = max(k for k in range(need + 1) if need - k >= agree * need)
    # elsewhere: wrong words cut the stretch in wrong + 1 runs, the longest of at least this length
    return MASKS.get((need, wrong)) or ("1" * max(need // (wrong + 1), 1),)


class _Codes(dict):
    def __missing__(self, word: str) -> int:
        from xxhash import xxh64_intdigest

        if len(self) > 1 << 18:
            self.clear()
        x = self[word] = xxh64_intdigest(word.encode())
        return x


_CODES = _Codes()


def _forget() -> None:
    _CODES.clear()


def word_codes(text: str | None) -> np.ndarray:
    words = _WORD.findall(text.lower()) if text else []
    return np.fromiter(map(_CODES.__getitem__, words), np.uint64, len(words))


def seed_hashes(codes: np.ndarray, mask: str) -> np.ndarray:
    """Hash of the compared words at each position where the mask fits."""
    n = len(codes) - len(mask) + 1
    if n <= 0:
        return np.zeros(0, np.uint64)
    g = np.full(n, len(mask), np.uint64)
    for i, c in enumerate(mask):
        if c == "1":
            g = g * np.uint64(0xD6E8FEB86659FD93) + codes[i : i + n]
    g ^= g >> np.uint64(31)
    return g * np.uint64(0x9FB21C651E98DF25)


def overlaps(doc: np.ndarray, item: np.ndarray, shift: int, stretch: int, agree: float, tolerant: int = 0) -> bool:
    """Does the alignment ``doc[shift + k] ~ item[k]`` hold a stretch with enough equal words?"""
    lo, hi = max(0, -shift), min(len(item), len(doc) - shift)
    need, agree = min(stretch, len(item)), agree if len(item) >= tolerant else 1.0
    if hi - lo < need:
        return False
    total = np.concatenate(([0], np.cumsum(doc[shift + lo : shift + hi] == item[lo:hi])))
    return bool((total[need:] - total[:-need]).max() >= agree * need)


class Index:
    """Benchmark seeds: per mask sorted hashes with item and position."""

    def __init__(self, items: list[tuple[int, np.ndarray]], stretch: int = 13, agree: float = 0.8, tolerant: int = 0):
        self.items, self.rule, self.tolerant = items, (stretch, agree), tolerant
        use: dict[str, list[int]] = {}
        for k, (_, c) in enumerate(items):
            for mask in masks_for(len(c), stretch, agree, tolerant) if len(c) else ():
                use.setdefault(mask, []).append(k)
        self.tables = {}
        for mask, of in use.items():
            rows = [seed_hashes(items[k][1], mask) for k in of]
            h = np.concatenate(rows)
            item = np.repeat(of, [len(r) for r in rows])
            pos = np.concatenate([np.arange(len(r)) for r in rows])
            order = np.argsort(h, kind="stable")
            self.tables[mask] = (h[order], item[order], pos[order])

    def matches(self, doc: np.ndarray, stretch: int, agree: float) -> list[int]:
        """Ids of the items that contaminate a document."""
        if (stretch, agree) != self.rule:
            return Index(self.items, stretch, agree, self.tolerant).matches(doc, stretch, agree)
        tried: set[tuple[int, int]] = set()
        found: set[int] = set()
        for mask, (h, item, pos) in self.tables.items():
            own = seed_hashes(doc, mask)
            if not len(own) or not len(h):
                continue
            lo = np.searchsorted(h, own)
            for p in np.flatnonzero(h[np.minimum(lo, len(h) - 1)] == own).tolist():
                k = int(lo[p])
                while k < len(h) and h[k] == own[p]:
                    pair = (int(item[k]), p - int(pos[k]))
                    k += 1
                    if pair in tried or self.items[pair[0]][0] in found:
                        continue
                    tried.add(pair)
                    if overlaps(doc, self.items[pair[0]][1], pair[1], stretch, agree, self.tolerant):
                        found.add(self.items[pair[0]][0])
        return sorted(found)


def contamination(docs: DataFrame, benchmark: DataFrame, id_col: str = "doc_id", text_col: str = "text", item_col: str = "item_id", item_text: str = "text", stretch: int = 13, agree: float = 0.8, least: int = 5, most_seeds: int = 4_000_000) -> DataFrame:
    """``(doc_id, contaminated, n_items, items)`` for every row."""
    items = benchmark.select(F.col(item_col).cast("long").alias("item_id"), F.col(item_text).cast("string").alias("item_text")).where("item_id is not null and item_text is not null")
    rows = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string").alias("text"))
    finder = _finder(items, stretch, agree, least, most_seeds)
    if finder is None:
        return _joined(rows, items, stretch, agree, least)

    def run(batches):
        import pyarrow as pa

        for whole in batches:
            for batch in blocks(whole, 4 << 20):
                found = [finder(t) for t in batch.column(1).to_pylist()]
                yield pa.RecordBatch.from_arrays([batch.column(0), pa.array([bool(f) for f in found]), pa.array([len(f) for f in found], pa.int32()), pa.array(found, pa.list_(pa.int64()))], names=["doc_id", "contaminated", "n_items", "items"])

    return rows.mapInArrow(worker(run, "decontam", _forget), "doc_id long, contaminated boolean, n_items int, items array<long>")


def _finder(items: DataFrame, stretch: int, agree: float, least: int, most_seeds: int):
    """A function text -> item ids over the broadcast index, or None if the benchmark is too large to broadcast."""
    spark = items.sparkSession
    ship_package(spark)
    words = items.agg(F.coalesce(F.sum(F.regexp_count("item_text", F.lit(r"[\p{L}\p{N}]+"))), F.lit(0))).first()[0]
    if words * max(map(len, MASKS.values())) > most_seeds:
        return None
    kept = [(r.item_id, c) for r in items.collect() if len(c := word_codes(r.item_text)) >= least]
    held = spark.sparkContext.broadcast(Index(sorted(kept, key=lambda x: x[0]), stretch, agree, TOLERANT))
    return lambda text: held.value.matches(word_codes(text), stretch, agree)


def _joined(rows: DataFrame, items: DataFrame, stretch: int, agree: float, least: int) -> DataFrame:
    """The same result through a shuffle join of the seeds, for benchmarks of any size."""

    def lengths(batches):
        import pyarrow as pa

        for batch in batches:
            n = np.unique([min(len(word_codes(t)), stretch) for t in batch.column(0).to_pylist()]).astype(np.int64)
            yield pa.RecordBatch.from_arrays([pa.array(n)], names=["n"])

    found = items.select("item_text").mapInArrow(worker(lengths, "decontam", _forget), "n long").distinct().collect()  # at most ``stretch`` numbers
    every = sorted({m for r in found if r.n >= max(min(least, stretch), 1) for m in masks_for(r.n, stretch, agree, TOLERANT)})

    def seeds(batches, item: bool = False):
        import pyarrow as pa

        kind = pa.int64() if item else pa.string()
        for whole in batches:
            for batch in blocks(whole, 4 << 20):
                for key, text in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                    codes = word_codes(text)
                    masks = every if not item else masks_for(len(codes), stretch, agree, TOLERANT) if len(codes) >= max(least, 1) else ()
                    h = np.unique(np.concatenate([np.zeros(0, np.uint64), *[seed_hashes(codes, m) for m in masks]]))
                    yield pa.RecordBatch.from_arrays([pa.array([key] * len(h), kind), pa.array(h.view(np.int64))], names=["key", "h"])

    def verify(batches):
        import pyarrow as pa

        for batch in batches:
            good = []
            for doc, text in zip(batch.column(2).to_pylist(), batch.column(3).to_pylist(), strict=True):
                item = word_codes(text)
                good.append(len(item) >= least and bool(Index([(0, item)], stretch, agree, TOLERANT).matches(word_codes(doc), stretch, agree)))
            yield pa.RecordBatch.from_arrays([batch.column(0).filter(pa.array(good)), batch.column(1).filter(pa.array(good))], names=["key", "item_id"])

    key = F.sha2(F.concat_ws("/", F.coalesce(F.col("doc_id").cast("string"), F.lit("")), F.coalesce("text", F.lit(""))), 256)
    keyed = rows.select(key.alias("key"), "text")
    left = keyed.mapInArrow(worker(seeds, "decontam", _forget), "key string, h long")
    right = items.select("item_id", "item_text").mapInArrow(lambda batches: seeds(batches, True), "key long, h long").select(F.col("key").alias("item_id"), "h")
    pairs = materialize(left.join(right, "h").select("key", "item_id").distinct(), "pairs")
    full = pairs.join(keyed.dropDuplicates(["key"]), "key").join(items, "item_id").select("key", "item_id", "text", "item_text")
    found = full.mapInArrow(worker(verify, "decontam", _forget), "key string, item_id long").groupBy("key").agg(F.sort_array(F.collect_set("item_id")).alias("items"))
    out = rows.select("doc_id", key.alias("key")).join(found, "key", "left")
    items_or_none = F.coalesce("items", F.array().cast("array<long>"))
    return out.select("doc_id", F.col("items").isNotNull().alias("contaminated"), F.size(items_or_none).cast("int").alias("n_items"), items_or_none.alias("items"))


def drop_contaminated(docs: DataFrame, benchmark: DataFrame, stretch: int = 13, agree: float = 0.8, least: int = 5, most_seeds: int = 4_000_000) -> DataFrame:
    """Documents that no benchmark item contaminates, all columns kept; filtered in the scan unless the benchmark is too large to hold."""
    items = benchmark.select(F.col("item_id").cast("long").alias("item_id"), F.col("text").cast("string").alias("item_text")).where("item_id is not null and item_text is not null")
    finder = _finder(items, stretch, agree, least, most_seeds)
    if finder is None:
        bad = _joined(docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text")), items, stretch, agree, least).where("contaminated").select(F.col("doc_id").alias("bad")).distinct()
        return docs.join(bad, docs["doc_id"].cast("long") == bad["bad"], "left_anti")
    at = docs.columns.index("text")

    def run(batches):
        import pyarrow as pa

        for whole in batches:
            for batch in blocks(whole, 4 << 20, at):
                yield batch.filter(pa.array([not finder(t) for t in batch.column(at).to_pylist()], pa.bool_()))

    return docs.mapInArrow(worker(run, "decontam", _forget), docs.schema)
