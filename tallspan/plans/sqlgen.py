"""SQL text of the methods for DuckDB: coordinates, products, and the unrolled power iteration by Gram-Schmidt."""

from __future__ import annotations

from ..functions.rng import gaussian_sql, rademacher_sql
from ..functions.vectors import stable_round_sql
from .workloads import CELLS


def matrix(name: str) -> list[str]:
    """Common table expressions: d (col_id j, keys) and a (i, j, v)."""
    return [
        f"cells AS MATERIALIZED ({CELLS[name]})",
        "d AS MATERIALIZED (SELECT row_number() OVER (ORDER BY k1, k2) - 1 j, k1, k2 FROM (SELECT DISTINCT k1, k2 FROM cells))",
        "a AS MATERIALIZED (SELECT i, j, v FROM cells JOIN d USING (k1, k2))",
    ]


def with_(ctes: list[str], query: str) -> str:
    return "WITH " + ",\n".join(ctes) + "\n" + query


def signs(width: int, seed: int = 42) -> str:
    return f"b AS MATERIALIZED (SELECT j, t, {rademacher_sql(seed, 'j', 't')} x FROM d, range({width}) r(t))"


def product(source: str, to: str) -> str:
    """A'A times a tidy block (j, t, x)."""
    return f"{to} AS MATERIALIZED (WITH c AS (SELECT i, t, sum(v * x) y FROM a JOIN {source} USING (j) GROUP BY i, t) SELECT a.j, c.t, sum(a.v * c.y) x FROM a JOIN c USING (i) GROUP BY a.j, c.t)"


def power_basis(width: int, q: int, seed: int = 42) -> list[str]:
    """q iterations from the Gaussian block; the last basis is `basis` (j, t, x)."""
    out = [f"b0 AS MATERIALIZED (SELECT j, t, {gaussian_sql(seed, 'j', 't')} x FROM d, range({width}) r(t))"]
    source = "b0"
    for r in range(1, q + 1):
        out.append(product(source, f"g{r}"))
        for t in range(width):
            last = f"(SELECT j, x FROM g{r} WHERE t = {t})"
            for s in range(t):
                name = f"p{r}_{t}_{s}"
                out.append(f"{name} AS MATERIALIZED (WITH u AS {last}, k AS (SELECT sum(u.x * z.x) h FROM u JOIN q{r}_{s} z USING (j)) SELECT u.j, u.x - k.h * z.x x FROM u JOIN q{r}_{s} z USING (j), k)")
                last = f"(SELECT j, x FROM {name})"
            out.append(f"q{r}_{t} AS MATERIALIZED (WITH u AS {last} SELECT j, x / (SELECT sqrt(sum(x * x)) FROM u) x FROM u)")
        source = f"b{r}"
        out.append(f"{source} AS MATERIALIZED (" + " UNION ALL ".join(f"SELECT j, {t} t, x FROM q{r}_{t}" for t in range(width)) + ")")
    out.append(f"basis AS (SELECT * FROM {source})")
    return out


def scores(name: str, width: int, q: int) -> list[str]:
    """lev (j, l, p) of a workload's columns."""
    return [*matrix(name), *power_basis(width, q), "lev AS MATERIALIZED (SELECT j, sum(x * x) l, sum(x * x) / sum(sum(x * x)) OVER () p FROM basis GROUP BY j)"]


rounded = stable_round_sql
