"""Byte-pair encoding and decoding by speculation and verification.

The vocabulary file is a word-level BPE with end-of-word marks: NFC, lower case, a split into
words, bytes shown as letters. For each distinct word a greedy longest match proposes tokens; the
proposal is the exact encoding if every token encodes to itself and every adjacent pair is
compatible, that is, no merge across their border would have come first. Both are tested for all
words of a block at once on arrays of token spines; only words that fail are merged exactly.
Results are remembered per white-space chunk (no token of this file crosses one), in two generations
of bounded size: a chunk not seen while a whole generation fills is forgotten. Words are remembered
likewise, since many new chunks are a known word beside other punctuation.

Edge cases: null text is empty and has no tokens; white space gives none; the special strings of
the file are single tokens wherever they stand; words of any length are handled; repeated rows
give repeated results.
"""

from __future__ import annotations

import hashlib
import json
import unicodedata
from pathlib import Path

import numpy as np
import regex
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import blocks, ship_package, worker

_SPLIT = regex.compile(r"'s|'t|'re|'ve|'m|'ll|'d|[\p{L}]+|[\p{N}]|[^\s\p{L}\p{N}]+")
_SPACE = regex.compile(r"\s+")
_END = "</w>"
#: Chunks that one of the two generations remembers.
_REMEMBER = 1 << 16
#: Words that one of the two generations remembers.
_REMEMBER_WORDS = 1 << 17
#: Letters up to which a word's merges are found by scanning its ranks; beyond, by a heap.
_SCAN = 48


def byte_letters() -> dict[int, str]:
    """The byte-to-letter map of byte-level vocabularies: printable bytes stand for themselves, others follow from U+0100."""
    own = [*range(33, 127), *range(161, 173), *range(174, 256)]
    rest = [b for b in range(256) if b not in own]
    return {b: chr(b) for b in own} | {b: chr(256 + k) for k, b in enumerate(rest)}


class Tokenizer:
    """Encoder and decoder over one vocabulary file, given by its path or by its content."""

    def __init__(self, path: str | bytes):
        spec = json.loads(path if isinstance(path, bytes) else Path(path).read_bytes())
        model = spec["model"]
        if model.get("end_of_word_suffix") != _END or model.get("ignore_merges"):
            raise ValueError("not a vocabulary with end-of-word marks")
        self.ids: dict[str, int] = model["vocab"]
        merges = [tuple(m.split(" ")) if isinstance(m, str) else tuple(m) for m in model["merges"]]
        self.rank = {m: i for i, m in enumerate(merges)}
        self.special = {t["content"]: t["id"] for t in spec["added_tokens"]}
        self.letters = byte_letters()
        self.tokens = {i: t for t, i in self.ids.items()} | {i: t for t, i in self.special.items()}
        self.longest = max(map(len, self.ids))
        self._specials = regex.compile("|".join(regex.escape(s) for s in sorted(self.special, key=len, reverse=True))) if self.special else None
        self._spines(merges)
        self.memory: dict[str, str] = {}
        self.older: dict[str, str] = {}
        self.words: dict[str, str] = {}
        self.older_words: dict[str, str] = {}
        self.table = {b: c for b, c in self.letters.items()}

    def _spines(self, merges) -> None:
        """Right and left spines of each token's merge tree, leaf first, and the ranks that consume each node."""
        size, top = max(self.tokens) + 1, np.iinfo(np.int32).max
        ids, made = self.ids, {}
        for r, (a, b) in enumerate(merges):
            made.setdefault(ids[a + b], (ids[a], ids[b], r))
        right: list[list[int]] = [[] for _ in range(size)]
        left: list[list[int]] = [[] for _ in range(size)]
        birth = np.full(size, -1, np.int64)
        for t in range(size):
            if t not in made:
                right[t], left[t] = [t], [t]
        for t, (a, b, r) in sorted(made.items(), key=lambda x: x[1][2]):
            right[t], left[t], birth[t] = [*right[b], t], [*left[a], t], r
        deep = max(map(len, right + left)) + 1
        self.right, self.left = np.zeros((size, deep), np.int32), np.zeros((size, deep), np.int32)
        self.right_until, self.left_until = np.full((size, deep), top, np.int64), np.full((size, deep), top, np.int64)
        for t in range(size):
            for spine, nodes, until in ((right[t], self.right, self.right_until), (left[t], self.left, self.left_until)):
                nodes[t, : len(spine)] = spine
                until[t, : len(spine) - 1] = birth[spine[1:]]
        codes = np.array([ids[a] * size + ids[b] for a, b in merges], np.int64)
        order = np.argsort(codes)
        self.codes, self.code_rank, self.size, self.never = codes[order], order.astype(np.int64), size, top
        # a token is sound if its parts are sound and compatible, and no other merge makes it first
        self.sound = np.ones(size, bool)
        parts = np.array([(a, b, t) for t, (a, b, r) in sorted(made.items(), key=lambda x: x[1][2])], np.int64).reshape(-1, 3)
        fine = self._border(parts[:, 0], parts[:, 1], birth[parts[:, 2]])
        for (a, b, t), ok in zip(parts.tolist(), fine.tolist(), strict=True):
            self.sound[t] = ok and self.sound[a] and self.sound[b]

    def _merge_rank(self, a: np.ndarray, b: np.ndarray) -> np.ndarray:
        code = a.astype(np.int64) * self.size + b
        at = np.minimum(np.searchsorted(self.codes, code), len(self.codes) - 1)
        return np.where(self.codes[at] == code, self.code_rank[at], self.never)

    def _border(self, a: np.ndarray, b: np.ndarray, allowed: np.ndarray | None = None) -> np.ndarray:
        """True where no merge across the border of tokens a and b precedes those inside them.

        The two spines grow from the border letters up in rank order (the left one first in a tie);
        a crossing merge wins if its rank is under that of the left node's next merge and not over
        that of the right node's. ``allowed``: rank of a final crossing merge that does not count.
        """
        i, j = np.zeros(len(a), np.int64), np.zeros(len(a), np.int64)
        ok, live = np.ones(len(a), bool), np.arange(len(a))
        while len(live):
            x, y, ki, kj = a[live], b[live], i[live], j[live]
            cross = self._merge_rank(self.right[x, ki], self.left[y, kj])
            ru, lu = self.right_until[x, ki], self.left_until[y, kj]
            wins = (cross < ru) & (cross <= lu) & (cross < self.never)
            final = (ru == self.never) & (lu == self.never)
            if allowed is not None:
                wins &= ~(final & (cross == allowed[live]))
            ok[live[wins]] = False
            first = ru <= lu
            i[live[first]] += 1
            j[live[~first]] += 1
            live = live[~wins & ~final]
        return ok

    def compatible(self, a: np.ndarray, b: np.ndarray) -> np.ndarray:
        """For arrays of adjacent token ids: would encoding the two strings together give the same two tokens?"""
        return self._border(a, b) & self.sound[a] & self.sound[b]

    def greedy(self, word: str) -> list[int]:
        """Longest match from the left over byte letters; the last token carries the end mark."""
        out, at, n, ids = [], 0, len(word), self.ids
        while at < n:
            if n - at + len(_END) <= self.longest + len(_END) and (t := ids.get(word[at:] + _END)) is not None:
                out.append(t)
                break
            for k in range(min(n - 1, at + self.longest), at, -1):
                if (t := ids.get(word[at:k])) is not None:
                    out.append(t)
                    at = k
                    break
            else:
                return []
        return out

    def merge(self, word: str) -> list[int]:
        """Exact merging: always the adjacent pair of least rank, leftmost first (for long words a heap over a linked list)."""
        parts = [*word[:-1], word[-1] + _END]
        n, rank = len(parts), self.rank
        if n <= _SCAN:
            return self._scan(parts)
        import heapq

        nxt, prv = [*range(1, n), -1], [-1, *range(n - 1)]
        heap = [(rank[p], i, p) for i, p in enumerate(zip(parts, parts[1:], strict=False)) if p in rank]
        heapq.heapify(heap)
        gone = [False] * n
        while heap:
            r, i, p = heapq.heappop(heap)
            j = nxt[i]
            if gone[i] or j < 0 or (parts[i], parts[j]) != p:
                continue
            parts[i] += parts[j]
            gone[j] = True
            nxt[i] = nxt[j]
            if nxt[j] >= 0:
                prv[nxt[j]] = i
            for k in (prv[i], i):
                if k >= 0 and nxt[k] >= 0 and (q := (parts[k], parts[nxt[k]])) in rank:
                    heapq.heappush(heap, (rank[q], k, q))
        return [self.ids[p] for p, g in zip(parts, gone, strict=True) if not g]

    def _scan(self, parts: list[str]) -> list[int]:
        """Merging of a short word's letters: the least of a list of ranks, one a pair, and its neighbours anew."""
        rank, never = self.rank.get, self.never
        ranks = [rank(p, never) for p in zip(parts, parts[1:], strict=False)]
        while ranks and (least := min(ranks)) < never:
            i = ranks.index(least)
            parts[i] += parts.pop(i + 1)
            del ranks[i]
            if i:
                ranks[i - 1] = rank((parts[i - 1], parts[i]), never)
            if i < len(ranks):
                ranks[i] = rank((parts[i], parts[i + 1]), never)
        return [self.ids[p] for p in parts]

    def encode_words(self, words: list[str]) -> list[list[int]]:
        """Token ids of byte-letter words: propose, verify all borders at once, merge the rest."""
        ids = [self.greedy(w) for w in words]
        size = np.fromiter(map(len, ids), np.int64, len(ids))
        flat = np.fromiter((t for x in ids for t in x), np.int64, int(size.sum()))
        of = np.repeat(np.arange(len(ids)), size)
        bad = np.zeros(len(ids), bool)
        bad[size == 0] = True
        np.logical_or.at(bad, of, ~self.sound[flat]) if len(flat) else None
        border = np.flatnonzero(of[1:] == of[:-1]) if len(flat) else np.zeros(0, np.int64)
        wrong = ~self._border(flat[border], flat[border + 1])
        bad[of[border[wrong]]] = True
        for k in np.flatnonzero(bad).tolist():
            ids[k] = self.merge(words[k])
        return ids

    def _learn(self, chunks: set[str]) -> None:
        """Remember the decimal ids, joined by spaces, of white-space chunks."""
        order = sorted(chunks)
        pieces = [_SPLIT.findall(c) for c in order]
        coded = self._coded({w for p in pieces for w in p})
        for c, p in zip(order, pieces, strict=True):
            self.memory[c] = coded[p[0]] if len(p) == 1 else " ".join([coded[w] for w in p])

    def _coded(self, words: set[str]) -> dict[str, str]:
        """Remembered words, these among them, with their decimal ids joined by spaces."""
        if len(self.words) > _REMEMBER_WORDS:
            self.words, self.older_words = {}, self.words
        fresh = words - self.words.keys()
        known = fresh & self.older_words.keys()
        self.words.update((w, self.older_words[w]) for w in known)
        listed, table = sorted(fresh - known), self.table
        ids = self.encode_words(["".join([table[b] for b in w.encode()]) for w in listed])
        self.words.update((w, " ".join(map(str, x))) for w, x in zip(listed, ids, strict=True))
        return self.words

    def chunks(self, text: str) -> list[str]:
        """White-space chunks of a text without special strings, normalised."""
        if not unicodedata.is_normalized("NFC", text):
            text = unicodedata.normalize("NFC", text)
        text = text.replace("Σ", "σ").lower()  # case mapping letter by letter, as the file's normaliser does
        if regex.search(r"[\x1c-\x1f]", text):
            return [c for c in _SPACE.split(text) if c]
        return text.split()

    def encode_batch(self, texts: list[str]) -> list[str]:
        """Per text its token ids in decimal, joined by one space."""
        cut: list[list] = []
        for t in texts:
            if self._specials and "<|" in t:
                row, at = [], 0
                for m in self._specials.finditer(t):
                    row += self.chunks(t[at : m.start()])
                    row.append(self.special[m[0]])
                    at = m.end()
                cut.append(row + self.chunks(t[at:]))
            else:
                cut.append(self.chunks(t))
        if len(self.memory) > _REMEMBER:
            self.memory, self.older = {}, self.memory
        fresh = {c for row in cut for c in row if c.__class__ is str and c not in self.memory}
        if fresh:
            if self.older:
                known = fresh & self.older.keys()
                self.memory.update((c, self.older[c]) for c in known)
                fresh -= known
            self._learn(fresh)
        get = self.memory.__getitem__
        return [" ".join([get(c) if c.__class__ is str else str(c) for c in row]) for row in cut]

    def decode(self, ids: str) -> str:
        """Text of decimal ids: the file names no decoder, so tokens are joined by spaces as they are."""
        return " ".join([self.tokens[int(i)] for i in ids.split()])

    def decode_batch(self, rows: list[str]) -> list[str]:
        named = self.__dict__.setdefault("_named", {str(i): t for i, t in self.tokens.items()})
        get = named.__getitem__
        return [" ".join(map(get, r.split())) for r in rows]


_LOADED: dict[str, Tokenizer] = {}


def _forget() -> None:
    _LOADED.clear()


def loaded(name: str, content: bytes | None = None) -> Tokenizer:
    """The tokenizer of a path, or of content under a name, built once a process."""
    if name not in _LOADED:
        _LOADED[name] = Tokenizer(content if content is not None else name)
    return _LOADED[name]


def encode(docs: DataFrame, path: str, id_col: str = "doc_id", text_col: str = "text", digests: bool = False) -> DataFrame:
    """``(doc_id, n_tokens, ids, decoded)`` per row; with ``digests`` the last two as SHA-256 (``ids_sha256``, ``decoded_sha256``).

    The driver alone opens ``path``; executors get the file's content (some megabytes, whatever the data).
    """
    spark = docs.sparkSession
    ship_package(spark)
    content = Path(path).read_bytes()
    held, digest = spark.sparkContext.broadcast(content), hashlib.sha256(content).hexdigest()
    names = ["ids_sha256", "decoded_sha256"] if digests else ["ids", "decoded"]
    sha = lambda s: hashlib.sha256(s.encode("utf-8")).hexdigest()

    def run(batches):
        import pyarrow as pa

        tok = loaded(digest, held.value)
        for whole in batches:
            for batch in blocks(whole, 1 << 19):
                ids = tok.encode_batch([t or "" for t in batch.column(1).to_pylist()])
                back = tok.decode_batch(ids)
                n = [s.count(" ") + 1 if s else 0 for s in ids]
                if digests:
                    left, right = pa.array([sha(s) for s in ids], pa.string()), pa.array([sha(s) for s in back], pa.string())
                else:
                    flat = np.array(" ".join([s for s in ids if s]).split(), np.int32)
                    left, right = pa.ListArray.from_arrays(pa.array(np.concatenate(([0], np.cumsum(n))), pa.int32()), pa.array(flat)), pa.array(back, pa.string())
                yield pa.RecordBatch.from_arrays([batch.column(0).cast(pa.int64()), pa.array(n, pa.int64()), left, right], names=["doc_id", "n_tokens", *names])

    kind = "string, decoded_sha256 string" if digests else "array<int>, decoded string"
    return docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string").alias("text")).mapInArrow(worker(run, "bpe", _forget), f"doc_id long, n_tokens long, {names[0]} {kind}")
