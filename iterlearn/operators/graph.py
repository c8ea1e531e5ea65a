"""Sub-graph counting, exact and by colour coding; force-directed layout."""

from __future__ import annotations

import math
from itertools import permutations

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans.loop import cut


def both_ways(edges: DataFrame) -> DataFrame:
    """``(a, b)`` for each edge in both directions; loops and repeats go."""
    e = edges.where("src <> dst").select(F.least("src", "dst").alias("a"), F.greatest("src", "dst").alias("b")).distinct()
    return e.unionByName(e.select(F.col("b").alias("a"), F.col("a").alias("b")))


def exact_count(edges: DataFrame, template: str) -> int:
    """Non-induced copies of p3, p4, star4 or triangle.

    Paths and stars follow from degrees (no enumeration); triangles close paths over edges directed
    from lower to higher degree, so a hub has few outgoing edges.
    """
    e = cut(both_ways(edges), "edges")
    deg = e.groupBy("a").agg(F.count(F.lit(1)).alias("d"))
    if template in ("p3", "star4"):
        k = 2 if template == "p3" else 3
        c = F.col("d") * (F.col("d") - 1) / 2 if k == 2 else F.col("d") * (F.col("d") - 1) * (F.col("d") - 2) / 6
        return int(deg.agg(F.coalesce(F.sum(c), F.lit(0))).first()[0])
    if template not in ("p4", "triangle"):
        raise ValueError(template)
    triangles = _triangles(e, deg)
    if template == "triangle":
        return triangles
    d = e.where("a < b").join(deg.select("a", F.col("d").alias("da")), "a").join(deg.select(F.col("a").alias("b"), F.col("d").alias("db")), "b")
    middles = d.agg(F.coalesce(F.sum((F.col("da") - 1) * (F.col("db") - 1)), F.lit(0))).first()[0]
    return int(middles) - 3 * triangles


def _triangles(e: DataFrame, deg: DataFrame) -> int:
    rank = F.struct("da", "a") < F.struct("db", "b")
    up = e.join(deg.select("a", F.col("d").alias("da")), "a").join(deg.select(F.col("a").alias("b"), F.col("d").alias("db")), "b").where(rank)
    up = cut(up.select("a", "b", F.struct("db", "b").alias("r")), "up")
    wedge = up.select("a", F.col("b").alias("p"), F.col("r").alias("s")).join(up.select("a", F.col("b").alias("q"), F.col("r").alias("t")), "a").where("s < t").select("p", "q")
    return wedge.join(up.select(F.col("a").alias("p"), F.col("b").alias("q")), ["p", "q"]).count()  # each wedge once, by the rank of its ends


def automorphisms(tree: list[tuple[int, int]]) -> int:
    n = max(max(e) for e in tree) + 1
    have = {frozenset(e) for e in tree}
    return sum(all(frozenset((p[a], p[b])) in have for a, b in tree) for p in permutations(range(n)))


def colour_of(v, trial: int, k: int, seed: int = 0):
    """Colour of a vertex: integer arithmetic that any SQL engine repeats."""
    return F.pmod(F.floor(F.pmod((v + 1) * (2654435761 + 2 * trial + seed), F.lit(2147483647)) / 7), F.lit(k))


def colourful_copies(edges: DataFrame, tree: list[tuple[int, int]], trial: int, seed: int = 0, w: int = 1, disk: bool = False) -> int:
    """Rooted maps of the tree onto vertices of all different colours, in one colouring.

    With ``w`` blocks a child's table lies in blocks of vertices; at visit s the edges of stripe b meet
    block (b - s) mod w, and what a visit sends is summed before the next. ``disk`` writes and rereads
    every table, as a chain of map/reduce jobs does.

    Dynamic programme over (vertex, colour set): a node's table is joined along the edges with its
    child's, keeping disjoint sets only, and summed; tables hold at most 2^k rows a vertex.
    """
    n = max(max(x) for x in tree) + 1
    e = cut(both_ways(edges), "edges")
    one = e.select("a").distinct().withColumn("c", colour_of(F.col("a"), trial, n, seed).cast("int")).select("a", F.expr("shiftleft(1, c)").alias("m"), F.lit(1).cast("long").alias("n"))
    child: dict[int, list[int]] = {i: [] for i in range(n)}
    near: dict[int, list[int]] = {i: [] for i in range(n)}
    for a, b in tree:
        near[a].append(b)
        near[b].append(a)
    order, seen = [0], {0}
    for x in order:
        for y in near[x]:
            if y not in seen:
                seen.add(y)
                child[x].append(y)
                order.append(y)

    def table(x: int) -> DataFrame:
        t = one
        for y in child[x]:
            s = table(y)
            s = s.select(F.col("a").alias("b"), F.col("m").alias("m2"), F.col("n").alias("n2"))
            if w > 1:
                s, moved = cut(s, "child"), None
                for turn in range(w):
                    here = e.where(F.pmod("b", F.lit(w)) == F.pmod(F.col("a") - turn, F.lit(w)))
                    sent = here.join(s, "b").groupBy("a", "m2").agg(F.sum("n2").alias("n2"))
                    moved = sent if moved is None else moved.unionByName(sent)
                moved = moved.groupBy("a", "m2").agg(F.sum("n2").alias("n2"))
            else:
                moved = e.join(s, "b").groupBy("a", "m2").agg(F.sum("n2").alias("n2"))
            moved = cut(moved, "moved") if disk else moved
            t = t.join(moved, "a").where("m & m2 = 0").groupBy("a", F.expr("m | m2").alias("m")).agg(F.sum(F.col("n") * F.col("n2")).alias("n"))
            t = cut(t, "table") if disk else t
        return t

    return int(table(0).agg(F.coalesce(F.sum("n"), F.lit(0))).first()[0])


def colour_count(edges: DataFrame, tree: list[tuple[int, int]], trials: int = 20, seed: int = 0) -> tuple[float, float]:
    """Estimated copies of a tree template and its standard error."""
    k = max(max(x) for x in tree) + 1
    scale = k**k / math.factorial(k) / automorphisms(tree)
    e = cut(edges, "edges")
    x = np.array([colourful_copies(e, tree, t, seed) * scale for t in range(trials)])
    return float(x.mean()), float(x.std(ddof=1) / math.sqrt(trials)) if trials > 1 else 0.0


#: Templates as edge lists.
TEMPLATES = {"p3": [(0, 1), (1, 2)], "p4": [(0, 1), (1, 2), (2, 3)], "p5": [(0, 1), (1, 2), (2, 3), (3, 4)], "star4": [(0, 1), (0, 2), (0, 3)], "tree5": [(0, 1), (0, 2), (1, 3), (1, 4)], "tree6": [(0, 1), (0, 2), (1, 3), (1, 4), (2, 5)], "tree7": [(0, 1), (0, 2), (1, 3), (1, 4), (2, 5), (2, 6)]}


def layout_start(edges: DataFrame) -> DataFrame:
    """``(v, x, y)``: hashed start places in the unit square."""
    v = both_ways(edges).select(F.col("a").alias("v")).distinct()
    return v.select("v", F.pmod(F.col("v") * 7919 + 13, F.lit(1009)).cast("double").alias("x0"), F.pmod(F.col("v") * 104729 + 29, F.lit(1013)).cast("double").alias("y0")).select("v", (F.col("x0") / 1009).alias("x"), (F.col("y0") / 1013).alias("y"))


def layout_step(place: DataFrame, edges: DataFrame, length: float, heat: float) -> DataFrame:
    """One round of springs and repulsion, moves capped by the temperature. All pairs of vertices meet in blocks."""
    e = both_ways(edges)
    a = place.select(F.col("v").alias("a"), F.col("x").alias("ax"), F.col("y").alias("ay"))
    b = place.select(F.col("v").alias("b"), F.col("x").alias("bx"), F.col("y").alias("by"))
    dx, dy = F.col("ax") - F.col("bx"), F.col("ay") - F.col("by")
    d2 = F.greatest(dx * dx + dy * dy, F.lit(1e-9))
    push = _repulsion(place, length)
    d = F.sqrt(d2)
    pull = e.join(a, "a").join(b, "b").groupBy(F.col("a").alias("v")).agg((-F.sum(dx * d / length)).alias("fx"), (-F.sum(dy * d / length)).alias("fy"))
    force = push.unionByName(pull).groupBy("v").agg(F.sum("fx").alias("fx"), F.sum("fy").alias("fy"))
    size = F.greatest(F.sqrt(F.col("fx") * F.col("fx") + F.col("fy") * F.col("fy")), F.lit(1e-9))
    step = F.least(size, F.lit(heat)) / size
    return place.join(force, "v", "left").select("v", (F.col("x") + F.coalesce(F.col("fx") * step, F.lit(0.0))).alias("x"), (F.col("y") + F.coalesce(F.col("fy") * step, F.lit(0.0))).alias("y"))


def _repulsion(place: DataFrame, length: float, block: int = 2048) -> DataFrame:
    """``(v, fx, fy)``: sum over all others of length^2 / distance along the direction, block against block.

    Each task holds two blocks; partial forces are summed per vertex.
    """
    parts = max(1, -(-place.count() // block))
    t = place.select("v", "x", "y", F.pmod(F.xxhash64("v"), F.lit(parts)).cast("int").alias("b"))
    every = F.explode(F.sequence(F.lit(0), F.lit(parts - 1)))
    left = t.select("v", "x", "y", F.col("b").alias("p"), every.alias("q"), F.lit(0).alias("side"))
    right = t.select("v", "x", "y", every.alias("p"), F.col("b").alias("q"), F.lit(1).alias("side"))

    def run(tab):
        import pyarrow as pa

        side, v, x, y = (tab[c].to_numpy() for c in ("side", "v", "x", "y"))
        a, b = np.flatnonzero(side == 0), np.flatnonzero(side == 1)
        dx, dy = x[a][:, None] - x[b][None], y[a][:, None] - y[b][None]
        f = length**2 / np.maximum(dx * dx + dy * dy, 1e-9)
        f[v[a][:, None] == v[b][None]] = 0
        return pa.table({"v": v[a], "fx": (dx * f).sum(1), "fy": (dy * f).sum(1)})

    return left.unionByName(right).groupBy("p", "q").applyInArrow(run, "v long, fx double, fy double").groupBy("v").agg(F.sum("fx").alias("fx"), F.sum("fy").alias("fy"))


def force_layout(edges: DataFrame, iters: int = 10, length: float = 0.05, heat: float = 0.1, cool: float = 0.9) -> DataFrame:
    place = cut(layout_start(edges), "layout")
    for t in range(iters):
        place = cut(layout_step(place, edges, length, heat * cool**t), "layout")
    return place
