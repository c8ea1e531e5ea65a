"""Embedding near-duplicates by a forest of random-projection trees.

Vectors are compared only inside a ``label``. Equal vectors collapse to one class first, so a
crowd of exact copies is one row with a weight. A label is split by ``trees`` trees, fitted on a
sample of at most ``sample`` classes of the whole table (by hash of the id), down to leaves of about
``leaf`` classes; every class is routed by them, on both sides where its projection lies within
``spill`` deviations or the largest distance of a linked pair of a threshold. A node whose halves
would cost as many comparisons as the whole, so many rows lie in that band, is a crowd: it stays one
leaf of any size, and a label that is one crowd is one leaf.
A leaf of more than ``block`` classes is cut into parts by hash, and each pair of parts is compared on
its own, so a task holds ``block`` vectors at most, whatever the data. Inside a leaf or pair of
parts every pair is compared, by products of matrices in single precision and in double precision
close to the threshold. A link is found in every leaf that its two classes share, and the
least of these counts it. Tasks return one row per class (its links, and the least class that it
reaches), never their pairs.

Edge cases: a null label, a null or zero vector, or one with null or non-finite components links
with nothing and is its own component; vectors of different lengths are never compared, those of
one length and label are; repeated vec_ids are separate rows of one vertex; empty tables give no
rows.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import connected_components, discard, materialize, ship_package


def block_links(x, raw, threshold: float, step: int = 96, other=None):
    """Pairs ``(i, j)`` of rows whose cosine reaches the threshold, all compared, ``step`` rows at a time: i < j, or,
    with the row numbers ``other``, i outside of them and j among them."""
    import numpy as np

    n, single, norm = len(x), x.astype(np.float32), np.sqrt(np.einsum("ij,ij->i", raw, raw))
    error = 1.2e-7 * (x.shape[1] + 16)  # bound of rounding in single precision, with room
    rows = np.arange(n) if other is None else np.setdiff1d(np.arange(n), other)
    right = None if other is None else single[other].T
    for lo in range(0, len(rows), step):
        some = rows[lo : lo + step]
        cos = single[some] @ (single[lo:].T if other is None else right)
        i, j = np.nonzero(cos >= threshold - error)
        close = cos[i, j] < threshold + error
        i, j = some[i], j + lo if other is None else other[j]
        if other is None:
            i, j, close = i[i < j], j[i < j], close[i < j]
        keep = ~close
        for at in range(0, len(i), 1 << 16):
            k = at + np.flatnonzero(close[at : at + (1 << 16)])
            keep[k] = np.einsum("ij,ij->i", raw[i[k]], raw[j[k]]) / (norm[i[k]] * norm[j[k]]) >= threshold
        yield i[keep], j[keep]


def _hook(root, i, j) -> None:
    """Join the components of linked rows; ``root`` maps each row to the least one of its component."""
    import numpy as np

    while True:
        a, b = root[i], root[j]
        apart = a != b
        if not apart.any():
            return
        i, j, a, b = i[apart], j[apart], a[apart], b[apart]
        np.minimum.at(root, np.maximum(a, b), np.minimum(a, b))
        while (root != root[root]).any():
            root[:] = root[root]


def _unit(vectors):
    import numpy as np

    raw = np.asarray(vectors, np.float64)
    return raw / np.sqrt(np.einsum("ij,ij->i", raw, raw))[:, None], raw


def _route(x, trees, spill: float, reach: float):
    """Leaves of each row under the trees (heap-numbered, offset per tree): ``(row, leaf)`` arrays."""
    import numpy as np

    rows, leaves = [], []
    for t, nodes in enumerate(trees):
        stack = [(1, np.arange(len(x)))]
        while stack:
            node, at = stack.pop()
            if node not in nodes:
                rows.append(at)
                leaves.append(np.full(len(at), (t << 40) + node))
                continue
            seed, mid, sd = nodes[node]
            z = x[at] @ np.random.default_rng(seed).standard_normal(x.shape[1])
            band = max(spill * sd, reach)
            stack += [(2 * node, at[z <= mid + band]), (2 * node + 1, at[z >= mid - band])]
    return np.concatenate(rows), np.concatenate(leaves)


def _grow(x, count: int, leaf: float, spill: float, seed: int, reach: float):
    """``count`` trees over a sample ``x``, split until a leaf holds at most ``leaf`` of it or is a crowd; none if so many don't split."""
    import numpy as np

    out = []
    for t in range(4 * count):
        nodes, stack = {}, [(1, np.arange(len(x)))]
        while stack:
            node, at = stack.pop()
            if len(at) <= leaf or len(at) < 16 or node >= 1 << 30:
                continue
            own = (seed, t, node)
            z = x[at] @ np.random.default_rng(own).standard_normal(x.shape[1])
            mid, sd = float(np.median(z)), float(z.std())
            band = max(spill * sd, reach)
            low, high = at[z <= mid + band], at[z >= mid - band]
            if len(low) ** 2 + len(high) ** 2 > 0.98 * len(at) ** 2:
                continue
            nodes[node] = (own, mid, sd)
            stack += [(2 * node, low), (2 * node + 1, high)]
        if nodes:  # else one leaf of all rows
            out.append(nodes)
        if len(out) == count:
            return out
    return []


def _by_kind(label, column):
    """Row numbers and unit vectors per (label, length) of an Arrow column of vectors."""
    import numpy as np

    flat = np.asarray(column.flatten())
    size = np.diff(np.asarray(column.offsets))
    start = np.cumsum(size) - size
    kinds: dict[tuple, list[int]] = {}
    for k, kind in enumerate(zip(label, size.tolist(), strict=True)):
        kinds.setdefault(kind, []).append(k)
    for kind, rows in kinds.items():
        yield kind, np.array(rows), _unit(flat[start[rows][:, None] + np.arange(kind[1])])[0]


def near_vectors(vectors: DataFrame, id_col: str = "vec_id", vec_col: str = "embedding", label_col: str = "label", threshold: float = 0.93, trees: int = 3, leaf: int = 2_000, spill: float = 0.25, block: int = 8_000, sample: int = 100_000, seed: int = 7) -> DataFrame:
    """``(vec_id, n_links, component_id, kept)`` for every row."""
    import numpy as np

    spark = vectors.sparkSession
    ship_package(spark)
    every = vectors.select(F.col(id_col).cast("long").alias("vec_id"), F.col(label_col).cast("long").alias("label"), F.col(vec_col).cast("array<double>").alias("v"))
    fine = F.col("v").isNotNull() & (F.size("v") > 0) & F.forall("v", lambda y: y.isNotNull() & ~F.isnan(y) & (F.abs(y) < float("inf"))) & F.exists("v", lambda y: y != 0)
    ok = fine & F.col("label").isNotNull() & F.col("vec_id").isNotNull()
    # copies: one class per label and vector, named by its least vec_id; the key is a hash pair of the components
    key = F.when(ok, F.concat(F.hex(F.xxhash64("v")), F.sha2(F.concat_ws(",", F.transform("v", lambda y: y.cast("string"))), 224)))
    keyed = materialize(every.select("vec_id", "label", "v", key.alias("key")), "vectors")
    classes = keyed.where("key is not null").groupBy("label", "key").agg(F.min("vec_id").alias("rep"), F.countDistinct("vec_id").alias("weight"), F.any_value("v").alias("v"))
    classes = materialize(classes.select("rep", "label", "key", "weight", "v"), "classes")
    reach = max(2 - 2 * threshold, 0.0) ** 0.5  # the largest distance of two linked unit vectors
    part, models = min(1.0, sample / max(classes.count(), 1)), {}
    if part * leaf < 16:  # so large a table has no more leaves than the sample can tell apart
        leaf = -(-16 // part)
    drawn = classes.where(F.pmod(F.xxhash64("rep"), F.lit(1 << 30)) < int(part * (1 << 30))).orderBy("rep").select("label", "v").toArrow()  # bounded by the sample
    for kind, _, x in _by_kind(drawn["label"].to_pylist(), drawn["v"].combine_chunks()):
        if grown := _grow(x, trees, leaf * part, spill, seed, reach):
            models[kind] = grown
    held = spark.sparkContext.broadcast(models)  # thresholds only: fewer numbers than the sample has rows

    def route(batches):
        import pyarrow as pa

        for batch in batches:
            rows, leaves = [], []
            for kind, at, x in _by_kind(batch["label"].to_pylist(), batch["v"]):
                r, b = _route(x, held.value.get(kind, [{}]), spill, reach)
                rows.append(at[r])
                leaves.append(b)
            row, place = np.concatenate([np.zeros(0, np.int64), *rows]), np.concatenate([np.zeros(0, np.int64), *leaves])
            order = np.lexsort((place, row))
            ends = np.concatenate(([0], np.cumsum(np.bincount(row, minlength=batch.num_rows)))).astype(np.int32)
            yield pa.RecordBatch.from_arrays([*batch.columns, pa.ListArray.from_arrays(pa.array(ends), pa.array(place[order]))], names=["rep", "label", "weight", "v", "leaves"])

    routed = classes.select("rep", "label", "weight", "v").mapInArrow(route, "rep long, label long, weight long, v array<double>, leaves array<long>")
    routed = materialize(routed.withColumn("dim", F.size("v")), "routed")
    places = routed.select("*", F.explode("leaves").alias("leaf"))
    large = routed.select("label", "dim", F.explode("leaves").alias("leaf")).groupBy("label", "dim", "leaf").agg(F.count(F.lit(1)).alias("n"))
    large = materialize(large.where(F.col("n") > block).select("label", "dim", "leaf", F.ceil(2 * F.col("n") / block).cast("int").alias("parts")), "large")
    if large.isEmpty():
        placed = places.withColumns({"own": F.lit(0), "lo": F.lit(0), "hi": F.lit(0)})
    else:
        cut = places.join(large, ["label", "dim", "leaf"], "left").withColumn("own", F.coalesce(F.pmod(F.xxhash64("rep", F.lit(seed)), F.col("parts")), F.lit(0)).cast("int"))
        others = F.when(F.col("parts").isNull(), F.array(F.lit(0))).otherwise(F.filter(F.sequence(F.lit(0), F.col("parts") - 1), lambda o: o != F.col("own")))
        placed = cut.withColumn("other", F.explode(others)).withColumns({"lo": F.least("own", "other"), "hi": F.greatest("own", "other")}).drop("parts", "other")

    def search(tab):
        import pyarrow as pa

        order = np.argsort(tab["rep"].to_numpy(), kind="stable")
        rep, weight, own = (tab[c].to_numpy()[order] for c in ("rep", "weight", "own"))
        flat = tab["v"].combine_chunks().flatten().to_numpy(zero_copy_only=False)
        x, raw = _unit(flat.reshape(len(rep), -1)[order])
        here, lo, hi = (tab[c][0].as_py() for c in ("leaf", "lo", "hi"))
        lists = tab["leaves"].combine_chunks()
        ends, flat = np.asarray(lists.offsets), np.asarray(lists.flatten())
        kinds: dict[bytes, int] = {}
        kind = np.fromiter((kinds.setdefault(flat[ends[k] : ends[k + 1]].tobytes(), len(kinds)) for k in order.tolist()), np.int64, len(order))
        sets = [set(np.frombuffer(b, np.int64).tolist()) for b in kinds]
        counted: dict[int, bool] = {}  # by the two lists of leaves: is this the least leaf that they share?

        def mine(i, j):
            different, place = np.unique(kind[i] * len(sets) + kind[j], return_inverse=True)
            for c in different.tolist():
                if c not in counted:
                    counted[c] = min(sets[c // len(sets)] & sets[c % len(sets)]) == here
            return np.fromiter((counted[c] for c in different.tolist()), bool, len(different))[place]

        def pairs():
            """All pairs of a leaf; of a pair of parts those across, and those inside a part where it first meets another."""
            if lo == hi:
                yield from block_links(x, raw, threshold)
                return
            yield from block_links(x, raw, threshold, other=np.flatnonzero(own == hi))
            for p in (lo, hi):
                if lo == 0 and (p != 0 or hi == 1):
                    at = np.flatnonzero(own == p)
                    for i, j in block_links(x[at], raw[at], threshold):
                        yield at[i], at[j]

        links, root = np.zeros(len(rep)), np.arange(len(rep))  # root: least index reached inside the leaf
        for i, j in pairs():
            _hook(root, i, j)
            if len(sets) > 1 or len(sets[0]) > 1:
                least = mine(i, j)
                i, j = i[least], j[least]
            links += np.bincount(i, weight[j], len(rep)) + np.bincount(j, weight[i], len(rep))
        return pa.table({"rep": pa.array(rep, pa.int64()), "links": pa.array(links.astype(np.int64)), "to": pa.array(rep[root], pa.int64())})

    found = materialize(placed.groupBy("label", "dim", "leaf", "lo", "hi").applyInArrow(search, "rep long, links long, to long"), "links")
    discard(routed)
    comp = connected_components(found.select("rep", "to").where("rep <> to"), "rep", "to")
    per = found.groupBy("rep").agg(F.sum("links").alias("links"))
    joined = classes.select("label", "key", "rep", "weight").join(per, "rep", "left").join(comp, F.col("rep") == F.col("node"), "left")
    joined = joined.select("label", "key", (F.coalesce("links", F.lit(0)) + F.col("weight") - 1).alias("n_links"), F.coalesce("root", "rep").alias("component_id"))
    out = keyed.select("vec_id", "label", "key").join(joined, ["label", "key"], "left")
    return out.select("vec_id", F.coalesce("n_links", F.lit(0)).cast("long").alias("n_links"), F.coalesce("component_id", "vec_id").alias("component_id")).withColumn("kept", F.coalesce(F.col("vec_id") == F.col("component_id"), F.lit(True)))
