"""SimHash near-duplicates by covering locality-sensitive hashing.

A text is lower-cased in A-Z, split at the six ASCII white-space bytes and cut into shingles of
``width`` words (a shorter text is one shingle). Each of the 64 fingerprint bits is the strict
majority of that bit over the XXH64 values (seed 42) of all shingles, repeats included.

Candidate search is exact. Every bit position carries a non-zero label of ``radius + 1`` bits; for
each non-zero vector v of that length, table v keeps the positions whose label has odd inner
product with v. Up to ``radius`` differing positions span at most ``radius`` dimensions, so some v
is orthogonal to all of their labels, and the pair agrees on everything table v keeps. Distinct
fingerprints are bucketed, never documents: a group of exact copies is one row. Buckets of at most
``bucket`` fingerprints are compared directly; for larger ones two fingerprints within two bits
are joined through a common point within one bit of both, which needs one row per free bit and no
pairs, so a crowded bucket stays linear and loses nothing.

Edge cases: null or blank text has fingerprint 0 and links like any other; rows with a null
doc_id keep a fingerprint and inherit the component; repeated rows are returned as often as they
come; an empty table gives no rows.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import blocks, connected_components, discard, materialize, ship_package, text_bytes, worker

#: Bytes 0x41-0x5A to 0x61-0x7A, the hash seed of the fingerprint.
_LOWER = bytes.maketrans(bytes(range(65, 91)), bytes(range(97, 123)))
_SEED = 42


#: Odd multipliers that derive further 64-bit hashes of a shingle.
_MIX = (0x9E3779B97F4A7C15, 0xD6E8FEB86659FD93, 0xC2B2AE3D27D4EB4F, 0x94D049BB133111EB, 0xBF58476D1CE4E5B9, 0xFF51AFD7ED558CCD, 0xA24BAED4963EE407)


def _spans(text: bytes, width: int) -> tuple[bytes, list[tuple[int, int]]]:
    """The words joined by blanks, and begin and end of each shingle in them."""
    import numpy as np

    words = text.translate(_LOWER).split()
    joined = b" ".join(words)
    if len(words) <= width:
        return joined, [(0, len(joined))] if words else []
    ends = np.cumsum(np.fromiter(map(len, words), np.int64, len(words)) + 1) - 1
    begins = np.concatenate(([0], ends[: -width] + 1))
    return joined, list(zip(begins.tolist(), ends[width - 1 :].tolist(), strict=True))


def _votes(h, parts: int):
    """How often each of ``parts`` x 64 bits is set in the (derived) hashes of shingles."""
    import numpy as np

    votes = np.zeros((parts, 64), np.int64)
    for k in range(parts):
        g = h
        if k:
            g = h.astype(np.uint64) * np.uint64(_MIX[k - 1])
            g = ((g ^ (g >> np.uint64(31))) * np.uint64(_MIX[-1])).astype(">u8")
        votes[k] = np.unpackbits(np.ascontiguousarray(g).view(np.uint8).reshape(-1, 8), axis=1).sum(axis=0, dtype=np.int64)
    return votes


def fingerprint(text: bytes, width: int = 3, parts: int = 1, chunk: int = 1 << 17) -> list[int]:
    """Fingerprint of one UTF-8 text: ``parts`` blocks of 64 bits (signed, as Spark's long); the first is the plain one."""
    import numpy as np
    from xxhash import xxh64_digest

    joined, spans = _spans(text, width)
    if not spans:
        return [0] * parts
    n = len(spans)
    votes = np.zeros((parts, 64), np.int64)
    for at in range(0, n, chunk):
        digests = b"".join([xxh64_digest(joined[a:b], _SEED) for a, b in spans[at : at + chunk]])
        votes += _votes(np.frombuffer(digests, ">u8"), parts)
    return [int.from_bytes(np.packbits(2 * v > n).tobytes(), "big", signed=True) for v in votes]


def fingerprints(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", width: int = 3, parts: int = 1) -> DataFrame:
    """``(doc_id, fp)`` for every row, copies of a text included; with more parts ``(doc_id, fp, fp1, fp2, ...)``."""
    ship_package(docs.sparkSession)
    names = ["doc_id", "fp", *[f"fp{k}" for k in range(1, parts)]]

    def run(batches):
        import pyarrow as pa

        for whole in batches:
            for batch in blocks(whole, 2 << 20):
                values = [fingerprint(t, width, parts) for t in text_bytes(batch.column(1))]
                yield pa.RecordBatch.from_arrays([batch.column(0).cast(pa.int64()), *[pa.array([v[k] for v in values], pa.int64()) for k in range(parts)]], names=names)

    return docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string").alias("text")).mapInArrow(worker(run), ", ".join(f"{n} long" for n in names))


def covering_masks(radius: int = 2, bits: int = 64) -> list[int]:
    """One mask per non-zero vector of ``radius + 1`` bits, as signed 64-bit integers."""
    vectors = range(1, 1 << (radius + 1))
    label = lambda i: 1 + i % len(vectors)
    masks = [sum(1 << i for i in range(bits) if bin(label(i) & v).count("1") & 1) for v in vectors]
    return [m - (1 << 64) if m >> 63 else m for m in masks]


def _signed(x: int) -> int:
    x &= (1 << 64) - 1
    return x - (1 << 64) if x >> 63 else x


def near_links(points: DataFrame, bucket: int = 32) -> DataFrame:
    """Edges ``(a, b)`` whose closure joins exactly the distinct ``fp`` values within two bits.

    Small buckets yield the linked pairs themselves; larger ones yield star edges to the least
    fingerprint around a shared midpoint - the same connected components either way.
    """
    masks = covering_masks(2)
    tables = F.array(*[F.struct(F.lit(t).cast("int").alias("t"), F.col("fp").bitwiseAND(F.lit(m)).alias("k")) for t, m in enumerate(masks)])
    rows = points.select("fp", F.explode(tables).alias("x")).select("fp", "x.t", "x.k")
    sizes = rows.groupBy("t", "k").agg(F.count(F.lit(1)).alias("n")).where("n > 1")
    rows = materialize(rows.join(sizes, ["t", "k"]), "covering")
    packed = rows.where(F.col("n") <= bucket).groupBy("t", "k").agg(F.sort_array(F.collect_list("fp")).alias("xs"))
    pairs = F.expr("flatten(transform(xs, (p, i) -> transform(filter(slice(xs, i + 2, size(xs)), q -> bit_count(p ^ q) <= 2), q -> struct(p as a, q as b))))")
    direct = packed.select(F.explode(pairs).alias("e")).select("e.a", "e.b")
    flips = F.array(*[F.array(F.lit(0).cast("long"), *[F.lit(_signed(1 << i)) for i in range(64) if not m >> i & 1]) for m in masks])
    mids = rows.where(F.col("n") > bucket).select("t", "k", "fp", F.explode(F.element_at(flips, F.col("t") + 1)).alias("flip")).select("t", "k", "fp", F.col("fp").bitwiseXOR(F.col("flip")).alias("mid"))
    star = mids.groupBy("t", "k", "mid").agg(F.min("fp").alias("a"))
    crowded = mids.join(star, ["t", "k", "mid"]).where("fp <> a").select("a", F.col("fp").alias("b"))
    return direct.unionByName(crowded).distinct()


def near_groups(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", width: int = 3, bucket: int = 32) -> DataFrame:
    """``(doc_id, fingerprint, component_id)`` per row; component_id is the least doc_id reachable by links."""
    prints = materialize(fingerprints(docs, id_col, text_col, width), "prints")
    points = materialize(prints.groupBy("fp").agg(F.min("doc_id").alias("least")), "points")
    comp = connected_components(near_links(points.select("fp"), bucket), "a", "b")
    placed = points.join(comp, points.fp == comp.node, "left").select("fp", "least", F.coalesce("root", "fp").alias("root"))
    heads = placed.groupBy("root").agg(F.min("least").alias("component_id"))
    of = materialize(placed.join(heads, "root").select("fp", "component_id"), "placed")
    return prints.join(of, "fp").select("doc_id", F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), "component_id")


def shingle_set(text: bytes, width: int):
    """Sorted distinct 64-bit hashes of the shingles of one text."""
    import numpy as np
    from xxhash import xxh64_digest

    joined, spans = _spans(text, width)
    return np.unique(np.frombuffer(b"".join([xxh64_digest(joined[a:b], _SEED) for a, b in spans]), ">u8").astype(np.uint64))


def set_print(s, parts: int, chunk: int = 1 << 17):
    """``parts`` x 64 SimHash bits of a shingle set: every distinct shingle has one vote."""
    import numpy as np

    votes = sum((_votes(s[at : at + chunk].astype(">u8"), parts) for at in range(0, len(s), chunk)), np.zeros((parts, 64), np.int64))
    return [int.from_bytes(np.packbits(2 * v > len(s)).tobytes(), "big", signed=True) for v in votes]


def band_keys(s, bands: int, depth: int):
    """One key per band: a hash of ``depth`` minima of the set under odd multipliers; none for an empty set."""
    import numpy as np

    if not len(s):
        return np.zeros(0, np.int64)
    factors = np.random.default_rng(_SEED).integers(0, 1 << 64, bands * depth, np.uint64) | np.uint64(1)
    least = np.full(len(factors), (1 << 64) - 1, np.uint64)
    for at in range(0, len(s) if bands else 0, 512):
        np.minimum(least, (factors[:, None] * s[None, at : at + 512]).min(axis=1), out=least)
    keys = np.arange(1, bands + 1, dtype=np.uint64)
    for column in least.reshape(bands, depth).T:
        keys = (keys ^ column) * np.uint64(_MIX[0])
        keys ^= keys >> np.uint64(31)
    return keys.view(np.int64)


def print_keys(f: int, masks: list[int]):
    """One key per covering mask: a hash of what the mask keeps of a signed 64-bit fingerprint; prints within the masks' radius share one."""
    import numpy as np

    keys = np.uint64(f & (1 << 64) - 1) & np.array([m & (1 << 64) - 1 for m in masks], np.uint64)
    keys = (keys ^ np.arange(1, len(masks) + 1, dtype=np.uint64) * np.uint64(_MIX[2])) * np.uint64(_MIX[1])
    return (keys ^ keys >> np.uint64(31)).view(np.int64)


def similar_groups(docs: DataFrame, width: int = 5, alike: float = 0.8, bands: int = 24, depth: int = 5, parts: int = 4, apart: float = 0.375, bucket: int = 32, crowd: int = 1_000_000) -> DataFrame:
    """``(doc_id, component_id)`` per row whose id is not null: near-duplicates by their sets of shingles.

    Two documents link if the Jaccard similarity of their shingle sets is at least ``alike``; this is
    computed from the sets themselves. Pairs to compare meet under one of the covering masks of
    :func:`covering_masks` over the first 64 SimHash bits, which no pair within two bits escapes. At 0.8
    about 15 % of the bits differ, so more distant copies meet in one of ``bands`` further keys, each made
    of ``depth`` minima of the set: at similarity J these miss a pair with probability
    (1 - J^depth)^bands, 0.00007 at 0.8 and less above. Pairs whose ``parts`` x 64 SimHash bits differ in
    more than ``apart`` of them are not compared (at 0.8 about 15 % differ, 19 % for the shortest texts,
    with a deviation of 2.4 %). Equal sets are one point. Only points that share a key have their sets
    written; each bucket is walked by breadth-first search in a task, a visited point against unvisited
    ones only and ``bucket`` sets at a time, so a crowd of near copies costs one pass and emits a star.

    A bucket of more than ``crowd`` shingles is dealt into parts of that size, anew for every key, and a
    part is walked alone. Near copies meet again in other parts of other bands, so their parts grow
    together; a dealt bucket that still holds two components is then walked by pairs of parts, until
    every two of its points have been in one walk. No walk holds more than two parts, no pair is missed.
    """
    ship_package(docs.sparkSession)
    texts = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text")).where("doc_id is not null")

    masks = covering_masks(2)

    def keys_of(s, f):
        import numpy as np

        return np.concatenate([print_keys(f[0], masks), band_keys(s, bands, depth)]) if len(s) else np.zeros(0, np.int64)

    def sketch(sets: bool):
        def run(batches):
            import pyarrow as pa
            from xxhash import xxh64_intdigest

            for whole in batches:
                for batch in blocks(whole, 2 << 20):
                    found = [shingle_set(t, width) for t in text_bytes(batch.column(1))]
                    digests = pa.array([_signed(xxh64_intdigest(s.tobytes(), _SEED)) for s in found], pa.int64())
                    bits = [set_print(s, parts) for s in found]
                    prints = pa.array(bits, pa.list_(pa.int64()))
                    last = pa.array([s.view("int64") if sets else keys_of(s, f) for s, f in zip(found, bits, strict=True)], pa.list_(pa.int64()))
                    size = pa.array([len(s) for s in found], pa.int64())
                    yield pa.RecordBatch.from_arrays([batch.column(0), digests, size, prints, last], names=["id", "digest", "size", "f", "shingles" if sets else "keys"])

        return worker(run)

    prints = materialize(texts.mapInArrow(sketch(False), "id long, digest long, size long, f array<long>, keys array<long>").withColumnRenamed("id", "doc_id"), "prints")
    points = materialize(prints.groupBy("digest", "f").agg(F.min("doc_id").alias("id"), F.any_value("size").alias("size"), F.any_value("keys").alias("keys")), "points")
    rows = points.select("id", "digest", "size", F.explode("keys").alias("key"))
    sizes = rows.groupBy("key").agg(F.count(F.lit(1)).alias("n"), F.sum("size").alias("words")).where("n > 1")
    sizes = sizes.select("key", F.least("n", F.ceil(F.col("words") / crowd)).cast("int").alias("parts"))
    rows = rows.join(sizes, "key").select("id", "digest", "key", "parts", F.pmod(F.xxhash64("id", "digest", "key"), F.col("parts")).cast("int").alias("part"))
    rows = materialize(rows, "bands")
    met = rows.select("id").distinct()
    sets = texts.join(met, texts.doc_id == met.id, "left_semi").mapInArrow(sketch(True), "id long, digest long, size long, f array<long>, shingles array<long>")
    sets = materialize(sets.drop("size").dropDuplicates(["id", "digest"]), "sets")
    limit = int(64 * parts * apart)

    def walk(tab):
        import numpy as np
        import pyarrow as pa

        ids = tab["id"].to_numpy()
        f = np.array(tab["f"].combine_chunks().flatten()).view(np.uint64).reshape(len(ids), -1)
        column = tab["shingles"].combine_chunks()
        ends, flat = np.asarray(column.offsets), np.asarray(column.values).view(np.uint64)
        own = [flat[p:q] for p, q in zip(ends[:-1].tolist(), ends[1:].tolist(), strict=True)]
        length = np.diff(ends)

        def linked(x, others):
            shared = np.zeros(len(others), np.int64)
            for at in range(0, len(others), bucket):
                some = others[at : at + bucket]
                each = np.concatenate([own[k] for k in some])
                place = np.minimum(np.searchsorted(own[x], each), len(own[x]) - 1)
                shared[at : at + bucket] = np.add.reduceat(own[x][place] == each, np.cumsum(length[some]) - length[some], dtype=np.int64)
            return shared >= alike * (length[x] + length[others] - shared) - 1e-9

        left, a, b = np.argsort(ids, kind="stable"), [], []
        while len(left):
            queue, root, left = [left[0]], left[0], left[1:]
            while queue and len(left):
                x = queue.pop()
                hit = np.bitwise_count(f[left] ^ f[x]).sum(axis=1) <= limit
                hit[hit] = linked(x, left[hit])
                queue += left[hit].tolist()
                b += ids[left[hit]].tolist()
                a += [int(ids[root])] * int(hit.sum())
                left = left[~hit]
        return pa.table({"a": pa.array(a, pa.int64()), "b": pa.array(b, pa.int64())})

    links = materialize(rows.join(sets, ["id", "digest"]).groupBy("key", "part").applyInArrow(walk, "a long, b long"), "links")
    comp = connected_components(links, "a", "b")
    dealt = rows.where("parts > 1")
    if not dealt.isEmpty():
        rooted = dealt.join(comp, dealt.id == comp.node, "left").groupBy("key").agg(F.min(F.coalesce("root", "id")).alias("least"), F.max(F.coalesce("root", "id")).alias("most"))
        mixed = materialize(rooted.where("least < most").select("key"), "mixed")
        if not mixed.isEmpty():
            other = F.explode(F.filter(F.sequence(F.lit(0), F.col("parts") - 1), lambda o: o != F.col("part"))).alias("other")
            pairs = dealt.join(mixed, "key").select("id", "digest", "key", "part", other).select("id", "digest", "key", F.least("part", "other").alias("lo"), F.greatest("part", "other").alias("hi"))
            more = pairs.join(sets, ["id", "digest"]).groupBy("key", "lo", "hi").applyInArrow(walk, "a long, b long")
            comp = connected_components(links.unionByName(more), "a", "b")
    discard(sets)
    discard(rows)
    of = points.join(comp, points.id == comp.node, "left").select("digest", "f", F.coalesce("root", "id").alias("component_id"))
    return prints.join(of, ["digest", "f"]).select("doc_id", "component_id")


def drop_near(docs: DataFrame, **kw) -> DataFrame:
    """Documents without all but the least-numbered one of each group of :func:`similar_groups`.

    Rows whose doc_id is null have no place in an order and stay.
    """
    keep = similar_groups(docs, **kw).where("doc_id = component_id").select(F.col("doc_id").alias("keep")).distinct()
    return docs.join(keep, docs["doc_id"].cast("long") == keep["keep"], "left_semi").union(docs.where(docs["doc_id"].isNull()))
