"""Matrix factorisation: stochastic gradients with block rotation, full gradients, alternating least squares, coordinate descent."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame, Observation
from pyspark.sql import functions as F

from ..functions.vector import seeded
from ..plans.loop import cut, drop, laid_out, stripe_labels

_FACTOR = "id long, f array<double>"
#: A block of factors (kind 0: own side, 1: other side, 2: error sums) as one row: ids ascending, factors in a row.
_BLOCK = "kind int, block int, ids array<long>, f array<double>"
#: Cells of the column factors up to which the error of an epoch gathers them in every stripe; beyond, ratings are joined.
GATHER_CELLS = 16_000_000
#: Solutions of a stripe of ALS as one row: ids ascending, factors in a row, how many of them go to each stripe of the other
#: side, their positions by stripe; error sums, number of ratings, and number of factors to send. Binary columns are arrays.
_SOLVED = "ids binary, f binary, goes binary, at binary, e double, n long, sent long"
#: Factor cells that may be under way at once in ALS, or three a rating where that is more: what a half-step has on disk beside the model.
SENT_CELLS = 1 << 25


def start(ids: DataFrame, dim: int, key: str) -> DataFrame:
    """``(id, f)``: deterministic start factors."""
    return ids.select(F.col(key).alias("id")).distinct().select("id", F.array(*[seeded("id", F.lit(d)) for d in range(1, dim + 1)]).alias("f"))


# blocks --------------------------------------------------------------------------------------------


def block_of(column: str, w: int):
    """Block 0..w-1 of an id: a multiplicative hash, since consecutive ids would pile up in few blocks."""
    return F.pmod(F.pmod(F.pmod(F.col(column), F.lit(2147483647)) * F.lit(2654435761), F.lit(2147483647)), F.lit(w)).cast("int")


def _label(block, labels: list[int]):
    return F.element_at(F.array(*[F.lit(k).cast("int") for k in labels]), block + 1)


def stripes_for(r: DataFrame, dim: int, least: int = 4, per: int = 8_000_000, cells: int = 8_000_000) -> int:
    """Number of stripes: ``least`` or more, at most ``per`` ratings and ``cells`` factor cells each; a million ratings each keep
    every core busy, and beyond the number of cores it is a multiple of that, so that rounds of tasks come out even."""
    n, users, items = r.agg(F.count(F.lit(1)), F.approx_count_distinct("u"), F.approx_count_distinct("i")).first()
    cores = r.sparkSession.sparkContext.defaultParallelism
    w = max(min(least, -(-n // 20_000)), 1, -(-n // per), -(-max(users, items) * dim // cells), min(cores, n // 1_000_000))
    return w if w <= cores else -(-w // cores) * cores


def range_stripes(r: DataFrame, dim: int, least: int, per: int = 4_000_000, cells: int = 8_000_000) -> int:
    """Number of stripes as :func:`stripes_for`; where the other side's factors pass ``cells``, ratings are so few a stripe that those they name cannot."""
    n, users, items = r.agg(F.count(F.lit(1)), F.approx_count_distinct("u"), F.approx_count_distinct("i")).first()
    widest = max(users, items) * dim
    named = per if widest <= cells else min(per, max(1, cells // dim))
    return max(min(least, -(-n // 20_000)), 1, -(-n // named), -(-widest // cells))


def bounds_of(r: DataFrame, w: int) -> dict[str, np.ndarray]:
    """Per side the ids, ascending, at which ranges 1 to w - 1 begin; ranges hold about equal numbers of ratings."""
    if w == 1:
        return {side: np.zeros(0, np.int64) for side in "ui"}
    at = [k / w for k in range(1, w)]
    cuts = r.agg(*[F.percentile_approx(side, at, max(10_000, 100 * w)).alias(side) for side in "ui"]).first()
    return {side: np.array(cuts[side] or [], np.int64) for side in "ui"}


def range_of(column: str, bounds: list[int]):
    """Range 0..len(bounds) of an id: the number of ``bounds`` not over it, by halving."""

    def between(lo: int, hi: int):
        if lo == hi:
            return F.lit(lo)
        mid = (lo + hi) // 2
        return F.when(F.col(column) < bounds[mid], between(lo, mid)).otherwise(between(mid + 1, hi))

    return between(0, len(bounds)).cast("int")


def packed(r: DataFrame, w: int, labels: list[int], own: str, tag: str, order: list, diagonal: bool = False, rows: int = 1 << 16, block=None) -> DataFrame:
    """Ratings in stripes of ``own``, laid out once: ``(stripe, k, diag, u, i, r)``, up to ``rows`` ratings a row, in ``order``.

    With ``diagonal`` a folder holds the blocks whose column block is the stripe's number less ``diag``; the first of ``order`` is
    then a number from 0 to 2^31 - 1, and both are sorted by as one number, which decides most comparisons.
    ``block`` numbers the stripe of a rating; by default a hash of its ``own`` id does.
    """
    other = "i" if own == "u" else "u"
    block = block_of(own, w) if block is None else block
    diag = F.pmod(block_of(own, w) - block_of(other, w), F.lit(w)) if diagonal else F.lit(0)
    flat = r.select("u", "i", F.col("r").cast("double").alias("r"), _label(block, labels).alias("stripe"), diag.cast("int").alias("diag"))
    first = [F.shiftleft(F.col("diag").cast("long"), 31) + order[0], *order[1:]] if diagonal else order
    flat = flat.repartition(w, "stripe").sortWithinPartitions(*first)

    def run(batches):
        import pyarrow as pa

        number = 0

        def emit(part):
            nonlocal number
            number += 1
            cut_at = pa.array([0, part.num_rows], pa.int32())
            lists = [pa.ListArray.from_arrays(cut_at, pa.concat_arrays(part[c].chunks)) for c in ("u", "i", "r")]
            return pa.RecordBatch.from_arrays([pa.array([part["stripe"][0].as_py()], pa.int32()), pa.array([number], pa.int32()), pa.array([part["diag"][0].as_py()], pa.int32()), *lists], names=["stripe", "k", "diag", "u", "i", "r"])

        held = None
        for b in batches:
            t = pa.Table.from_batches([b])
            held = pa.concat_tables([held, t]) if held is not None else t
            while held.num_rows:
                same = held["diag"].to_numpy()
                end = min(int(np.searchsorted(same, same[0], "right")), rows)
                if end == held.num_rows and end < rows:
                    break
                yield emit(held.slice(0, end))
                held = held.slice(end)
        if held is not None and held.num_rows:
            yield emit(held)

    schema = "stripe int, k int, diag int, u array<long>, i array<long>, r array<double>"
    return laid_out(flat.mapInArrow(run, schema), tag, w, "stripe", "diag" if diagonal else None)


def _unpacked(t):
    """Ids and values of the ratings in packed rows, in their order."""
    order = np.argsort(t["k"].to_numpy(), kind="stable")
    t = t.take(order)
    return tuple(t[c].combine_chunks().flatten().to_numpy(zero_copy_only=False) for c in ("u", "i", "r"))


def _where(t, mask):
    return t.take(np.flatnonzero(mask))


def _factor_blocks(t, dim: int):
    """``(ids ascending, factor matrix)`` of factor rows."""
    ids = t["ids"].combine_chunks().flatten().to_numpy()
    f = t["f"].combine_chunks().flatten().to_numpy().reshape(-1, dim)
    order = np.argsort(ids, kind="stable")
    return ids[order], f[order]


def _block_table(rows: list[tuple]):
    import pyarrow as pa

    kind, block, ids, f = zip(*rows, strict=True) if rows else ((), (), (), ())
    lists = [pa.ListArray.from_arrays(pa.array(np.concatenate(([0], np.cumsum([a.size for a in x]))).astype(np.int32)), pa.array(np.concatenate([np.zeros(0, x[0].dtype) if x else np.zeros(0), *[a.ravel() for a in x]]), k)) for x, k in ((ids, pa.int64()), (f, pa.float64()))]
    return pa.Table.from_arrays([pa.array(kind, pa.int32()), pa.array(block, pa.int32()), *lists], names=["kind", "block", "ids", "f"])


def _observed(blocks: DataFrame, tag: str) -> tuple[DataFrame, dict]:
    """Factor rows written, and the sums of their error rows (squared errors e, ratings n) from the same job."""
    seen = Observation()
    sums = [F.sum(F.when(F.col("kind") == 2, F.col("f")[k])).alias(name) for k, name in enumerate(("e", "n"))]
    return cut(blocks.observe(seen, *sums), tag), seen.get


def _started(r: DataFrame, dim: int, key: str, w: int, kind: int) -> DataFrame:
    """Start factors of one side as factor rows."""

    def pack(t):
        f = t["f"].combine_chunks().flatten().to_numpy().reshape(-1, dim)
        ids = t["id"].to_numpy()
        order = np.argsort(ids, kind="stable")
        return _block_table([(kind, t["block"][0].as_py(), ids[order], f[order])])

    return start(r, dim, key).withColumn("block", block_of("id", w)).groupBy("block").applyInArrow(pack, _BLOCK)


def _flat(blocks: DataFrame, dim: int) -> DataFrame:
    """``(id, f)`` of factor rows."""
    at = blocks.select("f", F.posexplode("ids").alias("pos", "id"))
    return at.select("id", F.slice("f", F.col("pos") * dim + 1, dim).alias("f"))


# gradients -----------------------------------------------------------------------------------------


def sgd(r: DataFrame, dim: int = 2, lam_p: float = 0.05, lam_q: float = 0.05, gamma: float = 0.05, epochs: int = 1, sync: str = "rotation", inner: str = "async", w: int | None = None, simultaneous: bool = True, chunk: int = 256, routing: str = "ring", kept: bool = False) -> tuple[DataFrame, DataFrame, list[dict]]:
    """``(P, Q, history)``.

    Ratings are cut into w row stripes and w column blocks and written once, a bucket a stripe. In
    substep s stripe b meets column block (b - s) mod w, so blocks in flight share no row and no
    column and the result does not depend on scheduling. A stripe reads its ratings in place; what is
    exchanged is one row of factors a block. ``w`` follows the number of ratings unless given.
    ``inner``: "async" applies chunks of ratings with the factors as they were at the chunk's start;
    "locking" applies them one by one (serial in a stripe). Either in hash order. ``sync``:
    "rotation"; "async" lets every stripe work on the whole Q of the last epoch and adds the deltas
    (bounded staleness of one epoch). ``routing`` "random" permutes the block order per epoch, as
    engines with wandering column tokens do. ``kept``: ``r`` is a written table, so it isn't written to be read more than once.
    """
    if sync not in ("rotation", "async") or inner not in ("locking", "async") or routing not in ("ring", "random"):
        raise ValueError((sync, inner, routing))
    held = None if w or kept or r.is_cached else cut(r.select("u", "i", F.col("r").cast("double").alias("r")), "ratings")  # counted, laid out, then its ids are listed
    r = held or r
    w = w or stripes_for(r, dim)
    labels = stripe_labels(r.sparkSession, w)
    order = [F.pmod(F.pmod(F.col("u") * 31 + F.col("i"), F.lit(2147483647)) * F.lit(1103515245), F.lit(2147483647)), "u", "i"]
    blocks = packed(r, w, labels, "u", "ratings", order, diagonal=True)
    base = r if held or kept else blocks.select(F.explode(F.arrays_zip("u", "i")).alias("x")).select("x.u", "x.i")
    model, history = cut(_started(base, dim, "u", w, 0).unionByName(_started(base, dim, "i", w, 1)), "model"), []
    if held:
        drop(held)
    size = model.where("kind = 1").agg(F.sum(F.size("f"))).first()[0] or 0

    def work(key, left, right):
        kind = right["kind"].to_numpy()
        if not len(kind):
            return _block_table([])
        (ip, fp), (iq, fq) = (_factor_blocks(_where(right, kind == k), dim) for k in (0, 1))
        fp, fq = fp.copy(), fq.copy()
        u, i, v = _unpacked(left)
        before = fq.copy() if sync == "async" else None
        pass_over(fp, fq, np.searchsorted(ip, u), np.searchsorted(iq, i), v, gamma, lam_p, lam_q, inner, simultaneous, chunk)
        own = np.flatnonzero(kind == 0)
        out = [(0, right["block"][int(own[0])].as_py(), ip, fp)] if len(own) else []
        if before is not None:
            fq -= before
        for k in np.flatnonzero(kind == 1).tolist():
            ids = right["ids"][k].values.to_numpy()
            out.append((1, right["block"][k].as_py(), ids, fq[np.searchsorted(iq, ids)]))
        return _block_table([*out, (2, 0, np.zeros(0, np.int64), np.array([0.0, len(v)]))])

    def error(key, left, right):
        kind, block = right["kind"].to_numpy(), right["block"].to_numpy()
        if not left.num_rows:
            return _block_table([])
        factors = {(a, b): (right["ids"][k].values.to_numpy(), right["f"][k].values.to_numpy().reshape(-1, dim)) for k, (a, b) in enumerate(zip(kind.tolist(), block.tolist(), strict=True))}
        own = int(block[kind == 0][0])
        total, n = 0.0, 0
        for k, diag in enumerate(left["diag"].to_pylist()):  # a row of ratings meets one column block, and nothing is copied
            u, i, v = (left[c][k].values.to_numpy() for c in ("u", "i", "r"))
            (ip, fp), (iq, fq) = factors[0, own], factors[1, (own - diag) % w]
            e = v - np.einsum("ij,ij->i", fp[np.searchsorted(ip, u)], fq[np.searchsorted(iq, i)])
            total, n = total + float(e @ e), n + len(v)
        return _block_table([(2, 0, np.zeros(0, np.int64), np.array([total, n]))])

    def meet(rows: DataFrame, here: DataFrame, f) -> DataFrame:
        return rows.groupBy("stripe").cogroup(here.groupBy("stripe")).applyInArrow(f, _BLOCK)

    everywhere = F.explode(F.array(*[F.lit(k).cast("int") for k in labels])).alias("stripe")
    for e in range(epochs):
        visited = 0
        turns = range(w) if routing == "ring" else np.random.default_rng(e).permutation(w).tolist()
        for s in turns if sync == "rotation" else [None]:
            p, q = model.where("kind = 0"), model.where("kind = 1")
            mine = p.withColumn("stripe", _label(F.col("block"), labels))
            theirs = q.withColumn("stripe", _label(F.pmod(F.col("block") + s, F.lit(w)).cast("int"), labels)) if s is not None else q.select("*", everywhere)
            rows = blocks.where(F.col("diag") == s) if s is not None else blocks
            after, sums = _observed(meet(rows, mine.unionByName(theirs), work), "substep")
            visited += sums["n"] or 0
            if s is None:
                deltas = after.where("kind = 1").unionByName(q).groupBy("block").applyInArrow(_added, _BLOCK)
                after, done = cut(after.where("kind = 0").unionByName(deltas), "model"), after
                drop(done)
            drop(model)
            model = after
        if size <= GATHER_CELLS:
            here = model.where("kind = 0").withColumn("stripe", _label(F.col("block"), labels)).unionByName(model.where("kind = 1").select("*", everywhere))
            total, n = meet(blocks, here, error).agg(F.sum(F.col("f")[0]), F.sum(F.col("f")[1])).first()
            err = float((total / n) ** 0.5) if n else float("nan")
        else:
            err = rmse(_flat(model.where("kind = 0"), dim), _flat(model.where("kind = 1"), dim), blocks.select(F.explode(F.arrays_zip("u", "i", "r")).alias("x")).select("x.*"))
        history.append({"epoch": e + 1, "visits": int(visited), "rmse": err})
    drop(blocks)
    return _flat(model.where("kind = 0"), dim), _flat(model.where("kind = 1"), dim), history


def _added(t):
    """Sum of factor rows of one block, which hold the same ids."""
    ids = t["ids"][0].values.to_numpy()
    f = t["f"].combine_chunks().flatten().to_numpy().reshape(t.num_rows, -1)
    return _block_table([(1, t["block"][0].as_py(), ids, f.sum(0))])


def pass_over(p, q, a, b, v, gamma, lam_p, lam_q, inner="locking", simultaneous=True, chunk=256, slice_=1 << 20) -> None:
    """Apply ratings ``v`` of (row a, column b) to the factor matrices in place."""
    if inner == "async":
        for at in range(0, len(v), chunk):
            i, j, r = a[at : at + chunk], b[at : at + chunk], v[at : at + chunk]
            if len(r) > slice_:  # gradients at the chunk's start, summed in slices, applied at its end
                dp, dq = np.zeros_like(p), np.zeros_like(q)
                for k in range(0, len(r), slice_):
                    i, j = a[at + k : min(at + k + slice_, at + chunk)], b[at + k : min(at + k + slice_, at + chunk)]
                    x, y = p[i], q[j]
                    e = (r[k : k + slice_] - np.einsum("ij,ij->i", x, y))[:, None]
                    for d, at_, g in ((dp, i, gamma * (e * y - lam_p * x)), (dq, j, gamma * (e * x - lam_q * y))):
                        for c in range(d.shape[1]):
                            d[:, c] += np.bincount(at_, g[:, c], len(d))
                p += dp
                q += dq
                continue
            x, y = p[i], q[j]
            e = (r - np.einsum("ij,ij->i", x, y))[:, None]
            for f, k, g in ((p, i, gamma * (e * y - lam_p * x)), (q, j, gamma * (e * x - lam_q * y))):
                order = np.argsort(k, kind="stable")
                edge = np.flatnonzero(np.diff(k[order], prepend=-1))
                f[k[order][edge]] += np.add.reduceat(g[order], edge, axis=0)
        return
    for turn in _turns(a, b):
        i, j = a[turn], b[turn]
        x, y = p[i], q[j]
        e = (v[turn] - np.einsum("ij,ij->i", x, y))[:, None]
        p[i] = new = x + gamma * (e * y - lam_p * x)
        q[j] = y + gamma * (e * (x if simultaneous else new) - lam_q * y)


def _turns(a: np.ndarray, b: np.ndarray):
    """Positions of ratings in turns: a rating's turn follows those of earlier ones of its row or column, so ratings of one
    turn share neither, and turn after turn gives what one rating after another gives."""
    rows, columns = [0] * (int(a.max()) + 1 if len(a) else 0), [0] * (int(b.max()) + 1 if len(b) else 0)
    turn = np.empty(len(a), np.int32)
    for at in range(0, len(a), 1 << 16):
        out = []
        for i, j in zip(a[at : at + (1 << 16)].tolist(), b[at : at + (1 << 16)].tolist(), strict=True):
            t, u = rows[i], columns[j]
            if u > t:
                t = u
            out.append(t)
            rows[i] = columns[j] = t + 1
        turn[at : at + len(out)] = out
    order = np.argsort(turn, kind="stable")
    yield from np.split(order, np.flatnonzero(np.diff(turn[order])) + 1) if len(order) else ()


def gd_step(r: DataFrame, p: DataFrame, q: DataFrame, dim: int, gamma: float, lam_p: float, lam_q: float) -> tuple[DataFrame, DataFrame]:
    """Gradients summed over all ratings, then one update: joins and aggregations only."""
    j = with_factors(r, p, q).withColumn("e", F.col("r") - _dot(dim))

    def new(side: str, own: str, other: str, f: DataFrame, lam: float) -> DataFrame:
        g = j.groupBy(F.col(side).alias("id")).agg(F.array(*[F.sum(F.col("e") * F.col(other)[d] - lam * F.col(own)[d]) for d in range(dim)]).alias("g"))
        return f.join(g, "id", "left").select("id", F.coalesce(F.zip_with("f", "g", lambda x, y: x + gamma * y), "f").alias("f"))

    return new("u", "pf", "qf", p, lam_p), new("i", "qf", "pf", q, lam_q)


def gd(r: DataFrame, dim: int = 2, gamma: float = 0.001, lam: float = 0.05, rounds: int = 3) -> tuple[DataFrame, DataFrame, list[float]]:
    p, q, history = start(r, dim, "u"), start(r, dim, "i"), []
    for _ in range(rounds):
        p, q = (cut(x) for x in gd_step(r, p, q, dim, gamma, lam, lam))
        history.append(rmse(p, q, r))
    return p, q, history


def with_factors(r: DataFrame, p: DataFrame, q: DataFrame) -> DataFrame:
    """Ratings with both factor rows: two joins on ids (the pull), never a broadcast of the model by default."""
    return r.join(p.select(F.col("id").alias("u"), F.col("f").alias("pf")), "u").join(q.select(F.col("id").alias("i"), F.col("f").alias("qf")), "i")


def _dot(dim: int):
    return sum((F.col("pf")[d] * F.col("qf")[d] for d in range(1, dim)), F.col("pf")[0] * F.col("qf")[0])


def predict(p: DataFrame, q: DataFrame, pairs: DataFrame, dim: int | None = None) -> DataFrame:
    from ..functions.vector import dot

    return with_factors(pairs, p, q).withColumn("prediction", _dot(dim) if dim else dot("pf", "qf")).drop("pf", "qf")


def rmse(p: DataFrame, q: DataFrame, r: DataFrame) -> float:
    return counted_rmse(p, q, r)[1]


def counted_rmse(p: DataFrame, q: DataFrame, r: DataFrame) -> tuple[int, float]:
    """Number of ratings whose row and column have factors, and their error, in one pass."""
    from ..functions.vector import dot

    e = with_factors(r, p, q).select((F.col("r") - dot("pf", "qf")).alias("e"))
    n, err = e.agg(F.count(F.lit(1)), F.sqrt(F.avg(F.col("e") * F.col("e")))).first()
    return n, float(err)


# alternating least squares -------------------------------------------------------------------------


def half_step(r: DataFrame, other: DataFrame, own: str, side: str, dim: int, lam: float, reg: str = "weighted") -> DataFrame:
    """Solve every row's ridge system.

    Ranks 1 and 2: Gram sums combine before the shuffle and the solve is closed form, all in generated
    code. Higher ranks: ratings with the other side's factors are routed to their row's partition and
    sorted; a task walks them, one symmetric rank-k update a row of ratings, and solves in batches by
    Cholesky. A row's state is one k x k matrix, whatever its number of ratings. A row with a singular
    system (ridge 0 and too few ratings) raises.
    """
    j = r.select(F.col(own).alias("id"), F.col(side).alias("o"), "r").join(other.select(F.col("id").alias("o"), "f"), "o")
    if dim <= 2:
        gram = [F.sum(F.col("f")[a] * F.col("f")[b]).alias(f"g{a}_{b}") for a in range(dim) for b in range(a + 1)]
        sums = j.groupBy("id").agg(*gram, *[F.sum(F.col("f")[a] * F.col("r")).alias(f"v{a}") for a in range(dim)], F.count(F.lit(1)).alias("n"))
        return _closed(sums, dim, lam, reg)

    def run(batches):
        import pyarrow as pa

        from ..functions.kernels import matrix_of, solve_spd

        at_once = max(1, (1 << 21) // (dim * dim))
        ids, grams, rights, counts = [], [], [], []

        def solved(k: int):
            g, n = np.array(grams[:k]), np.array(counts[:k], float)
            g[:, np.arange(dim), np.arange(dim)] += lam * (n if reg == "weighted" else np.ones(k))[:, None]
            x = solve_spd(g, np.array(rights[:k]))
            out = pa.RecordBatch.from_arrays([pa.array(ids[:k], pa.int64()), pa.array(x.tolist(), pa.list_(pa.float64()))], names=["id", "f"])
            del ids[:k], grams[:k], rights[:k], counts[:k]
            return out

        for b in batches:
            if not b.num_rows:
                continue
            key, f, v = b.column(0).to_numpy(), matrix_of(b.column(1)), b.column(2).to_numpy(zero_copy_only=False)
            edge = np.append(np.flatnonzero(np.concatenate(([True], key[1:] != key[:-1]))), len(key))
            for lo, hi in zip(edge.tolist(), edge[1:].tolist(), strict=False):
                x, y = f[lo:hi], v[lo:hi]
                if ids and ids[-1] == key[lo]:  # the row went on in this batch
                    grams[-1] += x.T @ x
                    rights[-1] += x.T @ y
                    counts[-1] += hi - lo
                else:
                    ids.append(int(key[lo]))
                    grams.append(x.T @ x)
                    rights.append(x.T @ y)
                    counts.append(hi - lo)
            while len(ids) > at_once:
                yield solved(at_once)
        while ids:
            yield solved(min(at_once, len(ids)))

    return j.select("id", "f", "r").repartition("id").sortWithinPartitions("id").mapInArrow(run, _FACTOR)


def _closed(s: DataFrame, dim: int, lam: float, reg: str) -> DataFrame:
    """Ranks 1 and 2 in closed form, inside generated code."""
    ridge = F.col("n") * lam if reg == "weighted" else F.lit(lam)
    a = F.col("g0_0") + ridge
    if dim == 1:
        return s.select("id", F.array(F.col("v0") / a).alias("f"))
    b, c = F.col("g1_0"), F.col("g1_1") + ridge
    det = a * c - b * b
    return s.select("id", F.array((c * F.col("v0") - b * F.col("v1")) / det, (a * F.col("v1") - b * F.col("v0")) / det).alias("f"))


def solve_rows(edge, at, v, f, lam: float, reg: str, cells: int = 2_000_000):
    """Ridge solutions of rows whose ratings ``v`` of columns ``at`` lie between ``edge``s; rows of equal length together."""
    from ..functions.kernels import solve_spd

    dim, count = f.shape[1], np.diff(edge)
    out, eye = np.zeros((len(count), dim)), np.arange(dim)
    for c in np.unique(count).tolist():
        rows = np.flatnonzero(count == c)
        some = max(1, cells // max(c * dim, dim * dim))
        for k in range(0, len(rows), some):
            here = rows[k : k + some]
            g, y = np.zeros((len(here), dim, dim)), np.zeros((len(here), dim, 1))
            for lo in range(0, c, max(1, cells // dim)):  # a long row goes in slices
                place = edge[here][:, None] + np.arange(lo, min(c, lo + max(1, cells // dim)))
                x = f[at[place]]
                t = x.transpose(0, 2, 1)
                g += t @ x
                y += t @ v[place][:, :, None]
            g[:, eye, eye] += lam * (c if reg == "weighted" else 1)
            out[here] = solve_spd(g, y[:, :, 0])
    return out


def als(r: DataFrame, dim: int = 2, lam: float = 0.05, iters: int = 2, reg: str = "weighted", w: int | None = None) -> tuple[DataFrame, DataFrame, list[float]]:
    """``(X, Y, history of train error)`` of any rank; column factors start deterministic.

    Ratings are written twice, once in stripes of either side, and read in place from then on. A
    half-step solves stripes: a stripe gets every factor that its ratings name once, solves its rows, and
    writes each solution once, with the stripes of the other side that name the row. Copies for those exist
    only under way, for as many stripes at a time as :data:`SENT_CELLS` has room for, and go with their job. The train
    error falls out of the second half-step, where both sides are at hand. A row lives in one stripe; its
    Gram matrix is summed in slices of its ratings. Stripes are ranges of ids with about equal numbers
    of ratings: rows whose numbers are near often name the same columns, so fewer factors are sent.
    """
    if reg not in ("weighted", "plain"):
        raise ValueError(reg)
    kept = None if w or r.is_cached else cut(r.select("u", "i", F.col("r").cast("double").alias("r")), "ratings")  # counted, then laid out
    r = kept or r
    w = w or range_stripes(r, dim, r.sparkSession.sparkContext.defaultParallelism)
    labels, bounds = stripe_labels(r.sparkSession, w), bounds_of(r, w)
    by_u = packed(r, w, labels, "u", "by_u", ["u", "i"], block=range_of("u", bounds["u"].tolist()))
    flat = kept or by_u.select(F.explode(F.arrays_zip("u", "i", "r")).alias("x")).select("x.u", "x.i", "x.r")
    by_i = packed(flat, w, labels, "i", "by_i", ["i", "u"], block=range_of("i", bounds["i"].tolist()))
    if kept:
        drop(kept)

    def solved(own: str, last: bool):
        def work(left, right):
            import pyarrow as pa

            u, i, v = _unpacked(left)
            mine, other = (u, i) if own == "u" else (i, u)
            if not len(v):
                return pa.table([pa.array([], pa.binary())] * 4 + [pa.array([], k) for k in (pa.float64(), pa.int64(), pa.int64())], names=["ids", "f", "goes", "at", "e", "n", "sent"])
            edge = np.append(np.flatnonzero(np.diff(mine, prepend=mine[0] - 1)), len(mine))
            ids = mine[edge[:-1]]
            owner, err = np.repeat(np.arange(len(ids)), np.diff(edge)), 0.0
            if right is None:  # start factors, nothing solved yet
                x = np.stack([(ids * 7919 + d * 104729) % 1009 / 1009.0 + 0.1 for d in range(1, dim + 1)], axis=1)
            else:
                known, f = (np.concatenate([np.frombuffer(a.as_buffer(), k) for a in right[c]]) for c, k in (("ids", np.int64), ("f", np.float64)))
                f, order = f.reshape(-1, dim), np.argsort(known, kind="stable")
                at = order[np.searchsorted(known, other, sorter=order)]
                x = solve_rows(edge, at, v, f, lam, reg)
                if own == "i":
                    e = v - np.einsum("ij,ij->i", f[at], x[owner])
                    err = float(e @ e)
            goes, k = np.zeros(w, np.int64), np.zeros(0, np.int64)
            if not last:
                place = np.searchsorted(bounds["i" if own == "u" else "u"], other, "right")
                to, k = np.divmod(np.unique(place * len(ids) + owner), len(ids))
                goes = np.bincount(to, minlength=w)
            row = [pa.array([a.tobytes()], pa.binary()) for a in (ids, x, goes.astype(np.int32), k.astype(np.int32))]
            return pa.table([*row, pa.array([err]), pa.array([len(v)], pa.int64()), pa.array([len(k)], pa.int64())], names=["ids", "f", "goes", "at", "e", "n", "sent"])

        return work

    def addressed(rows: DataFrame, lo: int, hi: int) -> DataFrame:
        """Factors that stripes ``lo`` to ``hi - 1`` of the other side name, a row for each pair of stripes."""

        def run(batches):
            import pyarrow as pa

            for b in batches:
                for k in range(b.num_rows):
                    ids, f, goes, at = (np.frombuffer(b[c][k].as_buffer(), t) for c, t in (("ids", np.int64), ("f", np.float64), ("goes", np.int32), ("at", np.int32)))
                    f, edge = f.reshape(-1, dim), np.concatenate(([0], np.cumsum(goes)))
                    to = (lo + np.flatnonzero(goes[lo:hi])).tolist()
                    parts = [at[edge[s] : edge[s + 1]] for s in to]
                    yield pa.RecordBatch.from_arrays([pa.array([labels[s] for s in to], pa.int32()), pa.array([ids[p].tobytes() for p in parts], pa.binary()), pa.array([f[p].tobytes() for p in parts], pa.binary())], names=["stripe", "ids", "f"])

        return rows.select("ids", "f", "goes", "at").mapInArrow(run, "stripe int, ids binary, f binary")

    def half(rows: DataFrame, own: str, model: DataFrame | None = None, before: dict | None = None, last: bool = False) -> tuple[DataFrame, dict]:
        """Solutions written, each once, and the sums beside them. Only as many stripes at a time as ``SENT_CELLS`` has room for."""
        work = solved(own, last)
        turns = 1 if model is None else min(w, max(1, -(-before["sent"] * dim // max(SENT_CELLS, 3 * before["n"]))))
        out, total = None, {"e": 0.0, "n": 0, "sent": 0}
        for t in range(turns):
            lo, hi = t * w // turns, (t + 1) * w // turns
            if model is None:
                x = rows.groupBy("stripe").applyInArrow(lambda left: work(left, None), _SOLVED)
            else:
                here = rows if turns == 1 else rows.where(F.col("stripe").isin(labels[lo:hi]))
                x = here.groupBy("stripe").cogroup(addressed(model, lo, hi).groupBy("stripe")).applyInArrow(work, _SOLVED)
            seen = Observation()
            out = cut(x.observe(seen, *[F.sum(c).alias(c) for c in total]), own, out)
            total = {c: a + (seen.get[c] or 0) for c, a in total.items()}
        return out, total

    def rows_of(model: DataFrame) -> DataFrame:
        def run(batches):
            import pyarrow as pa

            for b in batches:
                for k in range(b.num_rows):
                    ids, f = b["ids"][k].as_buffer(), b["f"][k].as_buffer()
                    ids = np.frombuffer(ids, np.int64)
                    yield pa.RecordBatch.from_arrays([pa.array(ids), pa.ListArray.from_arrays(pa.array(np.arange(len(ids) + 1) * dim, pa.int32()), pa.array(np.frombuffer(f, np.float64)))], names=["id", "f"])

        return model.select("ids", "f").mapInArrow(run, _FACTOR)

    (y, sums), x, history = half(by_i, "i"), None, []
    for t in range(iters):
        x, sums = half(by_u, "u", y, sums)
        drop(y)
        y, sums = half(by_i, "i", x, sums, last=t == iters - 1)
        history.append(float((sums["e"] / sums["n"]) ** 0.5) if sums["n"] else float("nan"))
        if t < iters - 1:
            drop(x)
    drop(by_u, by_i)
    return rows_of(x), rows_of(y), history


def _leaves(x: np.ndarray, size: int) -> list[np.ndarray]:
    """Row numbers in leaves of at most ``size``: halved at the median of the widest coordinate."""
    out, todo = [], [np.arange(len(x))]
    while todo:
        rows = todo.pop()
        if len(rows) <= size:
            out.append(rows)
            continue
        some = x[rows]
        half = len(rows) // 2
        order = np.argpartition(some[:, np.ptp(some, axis=0).argmax()], half)
        todo += [rows[order[half:]], rows[order[:half]]]
    return out


def _balls(x: np.ndarray, leaves: list[np.ndarray]) -> tuple[np.ndarray, np.ndarray]:
    """Centre and radius of every leaf."""
    centre = np.array([x[k].mean(0) for k in leaves])
    return centre, np.array([np.sqrt(((x[k] - c) ** 2).sum(1).max()) for k, c in zip(leaves, centre, strict=True)])


def best_items(a: np.ndarray, b: np.ndarray, n: int, leaf: int = 64, slack: float = 1e-9) -> tuple[np.ndarray, np.ndarray]:
    """Row numbers of ``b`` and scores of the n best items of every row of ``a``, the lower number first where scores are equal.

    Exact: users and items lie in small balls; a ball of items is skipped only if the greatest score that it can have with a
    ball of users stays under the n-th best that each of these already has, by more than rounding (``slack``).
    """
    n = min(n, len(b))
    users, items = _leaves(a, leaf), [np.sort(k) for k in _leaves(b, leaf)]
    (ca, ra), (cb, rb) = _balls(a, users), _balls(b, items)
    na, nb = np.sqrt((ca**2).sum(1)), np.sqrt((cb**2).sum(1))
    top, score = np.empty((len(a), n), np.int64), np.empty((len(a), n))
    for g, rows in enumerate(users):
        reach = cb @ ca[g] + ra[g] * nb + rb * na[g] + ra[g] * rb + slack * (na[g] + ra[g]) * (nb + rb)
        x, best, held, least, at, take = a[rows], np.zeros((len(rows), 0)), np.zeros((len(rows), 0), np.int64), -np.inf, 0, 2
        order = np.argsort(-reach)
        while at < len(order) and (best.shape[1] < n or reach[order[at]] >= least):
            some = np.concatenate([items[k] for k in order[at : at + take] if best.shape[1] < n or reach[k] >= least])
            s = sum(x[:, d][:, None] * b[some, d][None] for d in range(a.shape[1]))
            if len(some) > n:  # only items that are among the n best of some user are sorted
                near = (s >= np.partition(s, -n, axis=1)[:, -n, None]).any(0)
                s, some = s[:, near], some[near]
            best, held = np.concatenate([best, s], 1), np.concatenate([held, np.broadcast_to(some, s.shape)], 1)
            keep = np.lexsort((held, -best), axis=1)[:, :n]
            best, held = np.take_along_axis(best, keep, 1), np.take_along_axis(held, keep, 1)
            at, take = at + take, take * 2
            if best.shape[1] == n:
                least = best[:, -1].min()
        top[rows], score[rows] = held, best
    return top, score


def recommend(p: DataFrame, q: DataFrame, n: int) -> DataFrame:
    """``(u, i, score, rank)``: the n best items of every row. Item blocks meet user blocks; a task keeps n a user, found by :func:`best_items`."""
    parts = max(1, -(-q.count() // 500_000))
    wide = max(1, p.sparkSession.sparkContext.defaultParallelism)
    items = q.select("id", "f", F.pmod(F.xxhash64("id"), F.lit(parts)).cast("int").alias("block"))
    users = p.select("id", "f", F.explode(F.sequence(F.lit(0), F.lit(parts - 1))).alias("block"), F.pmod(F.xxhash64("id"), F.lit(wide)).cast("int").alias("part"))
    copies = items.select("id", "f", "block", F.explode(F.sequence(F.lit(0), F.lit(wide - 1))).alias("part"))

    def run(key, left, right):
        import pyarrow as pa

        from ..functions.kernels import matrix_of

        none = pa.table({"u": pa.array([], pa.int64()), "i": pa.array([], pa.int64()), "score": pa.array([], pa.float64())})
        if not left.num_rows or not right.num_rows:
            return none
        u, i = left["id"].to_numpy(), right["id"].to_numpy()
        order = np.argsort(i)
        top, score = best_items(matrix_of(left["f"]), matrix_of(right["f"])[order], n)
        return pa.table({"u": np.repeat(u, top.shape[1]), "i": i[order][top.ravel()], "score": score.ravel()})

    from pyspark.sql import Window

    cand = users.groupBy("part", "block").cogroup(copies.groupBy("part", "block")).applyInArrow(run, "u long, i long, score double")
    rank = F.row_number().over(Window.partitionBy("u").orderBy(F.desc("score"), "i"))
    return cand.withColumn("rank", rank).where(F.col("rank") <= n)


# coordinate descent --------------------------------------------------------------------------------


def ccd(r: DataFrame, dim: int = 2, lam: float = 0.05, sweeps: int = 1) -> tuple[DataFrame, DataFrame, list[float]]:
    """Closed-form coordinate sweeps: for each d, all rows' d-th entries, then all columns'."""
    p, q, history = start(r, dim, "u"), start(r, dim, "i"), []

    def coordinate(own: DataFrame, side: str, mine: str, theirs: str, d: int) -> DataFrame:
        j = with_factors(r, p, q)
        rest = F.col("r") - _dot(dim) + F.col(mine)[d] * F.col(theirs)[d]
        t = F.col(theirs)[d]
        new = j.groupBy(F.col(side).alias("id")).agg((F.sum(rest * t) / (lam * F.count(F.lit(1)) + F.sum(t * t))).alias("z"))
        return cut(own.join(new, "id").select("id", F.array(*[F.col("z") if k == d else F.col("f")[k] for k in range(dim)]).alias("f")))

    for _ in range(sweeps):
        for d in range(dim):
            p = coordinate(p, "u", "pf", "qf", d)
            q = coordinate(q, "i", "qf", "pf", d)
        history.append(rmse(p, q, r))
    return p, q, history
