"""Registered queries: a name, a DataFrame function and, where SQL can say it, an oracle."""

from __future__ import annotations

from collections.abc import Callable

QUERIES: dict[str, Callable] = {}
ORACLES: dict[str, str] = {}


def query(sql: str | None = None, name: str | None = None):
    """Register ``f(spark, sf_dir)`` under its own name, with the SQL that gives the same rows in DuckDB."""

    def add(f):
        key = name or f.__name__
        QUERIES[key] = f
        if sql:
            ORACLES[key] = sql
        return f

    return add


#: SQL fragments that derive the inputs (see sources.tables).
POINTS = "SELECT vec_id AS id, unnest(range(0, 64)) AS d, CAST(unnest(embedding) AS DOUBLE) AS x FROM embeddings"
RATINGS = "SELECT o_custkey AS u, l_partkey AS i, avg(l_quantity) / 10 AS r, min(l_orderkey) % 10 = 0 AS test FROM lineitem JOIN orders ON l_orderkey = o_orderkey GROUP BY 1, 2"
COPURCHASE = "SELECT a.p AS src, b.p AS dst FROM (SELECT DISTINCT l_orderkey o, l_partkey p FROM lineitem) a JOIN (SELECT DISTINCT l_orderkey o, l_partkey p FROM lineitem) b ON a.o = b.o AND a.p < b.p GROUP BY 1, 2 HAVING count(*) >= 2"
BASKETS = "SELECT DISTINCT l_orderkey AS basket, p_brand AS item FROM lineitem JOIN part ON l_partkey = p_partkey"
#: Three nearest coordinates as features of two classes: label parity of embeddings, and line items by return flag.
CLASSES = "SELECT vec_id AS id, CAST(embedding AS DOUBLE[]) AS x, label AS y FROM embeddings"


def kmeans_sql(rounds: int, k: int = 10) -> str:
    """Common table expressions m0, d0, a0, m1, ... of Lloyd rounds from the k lowest ids."""
    out = [f"p AS MATERIALIZED ({POINTS})", f"s AS (SELECT id, row_number() OVER (ORDER BY id) - 1 AS c FROM (SELECT DISTINCT id FROM p) ORDER BY id LIMIT {k})", "m0 AS MATERIALIZED (SELECT c, d, x AS mu FROM s JOIN p USING (id))"]
    for t in range(rounds):
        out.append(f"d{t} AS MATERIALIZED (SELECT id, c, sum((x - mu) * (x - mu)) AS d2 FROM p JOIN m{t} USING (d) GROUP BY id, c)")
        out.append(f"a{t} AS MATERIALIZED (SELECT id, c, d2 FROM (SELECT *, row_number() OVER (PARTITION BY id ORDER BY d2, c) AS rn FROM d{t}) WHERE rn = 1)")
        out.append(f"m{t + 1} AS MATERIALIZED (SELECT m{t}.c, m{t}.d, coalesce(n.mu, m{t}.mu) AS mu FROM m{t} LEFT JOIN (SELECT c, d, avg(x) AS mu FROM a{t} JOIN p USING (id) GROUP BY c, d) n ON n.c = m{t}.c AND n.d = m{t}.d)")
    return "WITH " + ",\n".join(out) + "\n"


def factors_sql(side: str, name: str, rank: int = 2) -> str:
    """Start factors of one side of the ratings table r."""
    cols = ", ".join(f"((id * 7919 + {d} * 104729) % 1009) / 1009.0::DOUBLE + 0.1::DOUBLE AS f{d}" for d in range(1, rank + 1))
    return f"{name} AS MATERIALIZED (SELECT id, {cols} FROM (SELECT DISTINCT {side} AS id FROM r))"
