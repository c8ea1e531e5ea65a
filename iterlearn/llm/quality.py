"""Quality scores by compression: two zstandard dictionaries, from good and from bad labelled texts.

A text is cut into pieces of ``piece`` bytes (all of them are used); each piece is compressed with
either dictionary and the sizes are summed. The difference of the sums, divided by their mean, is
the feature; isotonic regression on rows kept apart turns it into a probability.

Fitting reads at most ``sample`` labelled training rows (hash order of the id) and 2 MB a dictionary,
in equal shares of the texts; scoring reads every whole text. Edge cases: null and empty texts have
difference 0 and a defined score; without labelled rows of both classes every text gets the prior;
rows with a null id are scored, never learned from; of a repeated id one text is learned from.
"""

from __future__ import annotations

import numpy as np
import zstandard as zstd
from pyspark.sql import DataFrame

from .boost import Isotonic
from .toxicity import labelled_sample, score_texts


class Model:
    def __init__(self, good: bytes, bad: bytes, level: Isotonic | None, piece: int, strength: int):
        self.good, self.bad, self.level, self.piece, self.strength, self.pair = good, bad, level, piece, strength, None

    def __getstate__(self):
        return {**self.__dict__, "pair": None}

    def difference(self, texts: list[str]) -> np.ndarray:
        """Normalised compressed-size difference, above 0 if the good dictionary fits better."""
        if self.pair is None:
            self.pair = [zstd.ZstdCompressor(level=self.strength, dict_data=_prepared(d, self.strength), write_content_size=False, write_dict_id=False) for d in (self.good, self.bad)]
        a, b = (c.compress for c in self.pair)
        out = np.zeros(len(texts))
        for i, t in enumerate(texts):
            raw = t.encode("utf-8", "replace")
            if raw:
                x = y = 0
                for at in range(0, len(raw), self.piece):
                    part = raw[at : at + self.piece]
                    x += len(a(part))
                    y += len(b(part))
                out[i] = 2 * (y - x) / (x + y)
        return out

    def forget(self) -> None:
        """Drop the prepared dictionaries."""
        self.pair = None

    def __call__(self, texts: list[str]) -> np.ndarray:
        return self.level.predict(self.difference(texts))


def _prepared(data: bytes, level: int):
    d = zstd.ZstdCompressionDict(data, dict_type=zstd.DICT_TYPE_RAWCONTENT)
    d.precompute_compress(level=level)
    return d


def dictionary(texts: list[str], size: int, slice_bytes: int = 1024) -> bytes:
    """Raw dictionary content of at most ``size`` bytes: every text gives all of itself up to an equal share, longer ones
    slices of up to ``slice_bytes`` spread evenly from beginning to end."""
    raw = [r for t in texts if (r := t.encode("utf-8", "replace"))]
    left, share = size, 0
    lengths = sorted(map(len, raw))
    for k, n in enumerate(lengths):  # short texts leave their part to the others
        share = left // (len(lengths) - k)
        if n > share:
            break
        left, share = left - n, n
    out = []
    for r in raw:
        if len(r) <= share:
            out.append(r)
        elif share:
            parts = max(share // slice_bytes, min(3, share // 64), 1)  # beginning, middle and end at least
            width = share // parts
            out += [r[at : at + width] for at in np.linspace(0, len(r) - width, parts).astype(int).tolist()]
    return b"\n".join(out) or b"\n" * 8


def fit(texts: list[str], good: list[int], size: int = 2_000_000, piece: int = 1024, strength: int = 6) -> Model:
    y = np.array(good, int)
    part = np.arange(len(y)) % 2
    enough = min(y[part == 0].sum(), (1 - y)[part == 0].sum(), y[part == 1].sum(), (1 - y)[part == 1].sum()) >= 10 if len(y) else False
    use = part == 0 if enough else np.ones(len(y), bool)
    pick = lambda v: [t for t, u, k in zip(texts, use, y, strict=True) if u and k == v]
    model = Model(dictionary(pick(1), size), dictionary(pick(0), size), None, piece, strength)
    cal = part == 1 if enough else use
    model.level = Isotonic().fit(model.difference([t for t, c in zip(texts, cal, strict=True) if c]), y[cal])
    return model


def train(docs: DataFrame, labels: DataFrame, sample: int = 6000) -> Model:
    return fit(*labelled_sample(docs, labels, "quality", sample))


def score(docs: DataFrame, model: Model, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``(doc_id, score)`` for every row."""
    return score_texts(docs, model, id_col, text_col)
