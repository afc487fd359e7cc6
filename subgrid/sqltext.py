"""SQL twins of bins, dense units and clusters, for DuckDB."""

from __future__ import annotations

from fractions import Fraction

from subgrid.functions.grid import exact


def bins_ctes(source: str, dims: list[str], xi: int | list[int] = 10, bounds: tuple[float, float] | None = None) -> str:
    """CTEs p (rows) and c (b0..): equal intervals between the data's own or declared bounds."""
    xis = xi if isinstance(xi, list) else [xi] * len(dims)
    g = ", ".join(f"min({c})::DOUBLE AS lo{i}, max({c})::DOUBLE AS hi{i}" for i, c in enumerate(dims))
    cells = []
    for i, (c, x) in enumerate(zip(dims, xis, strict=True)):
        if bounds:
            lo, hi = (f"{float(v)}::DOUBLE" for v in bounds)
            cells.append(f"CASE WHEN {c} >= {lo} AND {c} < {hi} THEN least({x - 1}, CAST(floor(({c} - {lo}) / ({hi} - {lo}) * {float(x)}::DOUBLE) AS INTEGER)) END AS b{i}")
        else:
            cells.append(f"CASE WHEN {c} IS NULL THEN NULL WHEN hi{i} <= lo{i} THEN 0 ELSE least({x - 1}, CAST(floor(({c} - lo{i}) / (hi{i} - lo{i}) * {float(x)}::DOUBLE) AS INTEGER)) END AS b{i}")
    return f"p AS MATERIALIZED ({source}), g AS (SELECT {g} FROM p), c AS (SELECT {', '.join(cells)} FROM p, g)"


def units_ctes(source: str, dims: list[str], tau, xi: int | list[int] = 10, bounds: tuple[float, float] | None = None, limits: str | None = None, max_k: int | None = None) -> str:
    """Further CTEs u (k, sub, bins, n, items): dense units of every subspace from a cube."""
    t: Fraction = exact(tau)
    d = len(dims)
    used = [f"CASE WHEN (gid >> {d - 1 - i}) & 1 = 0 THEN {{}} END" for i in range(d)]
    subs, held = ", ".join(x.format(i) for i, x in enumerate(used)), ", ".join(x.format(f"b{i}") for i, x in enumerate(used))
    items = ", ".join(x.format(f"{i} * 1000 + b{i}") for i, x in enumerate(used))
    whole = " AND ".join(f"((gid >> {d - 1 - i}) & 1 = 1 OR b{i} IS NOT NULL)" for i in range(d))
    bs = ", ".join(f"b{i}" for i in range(d))
    size = " + ".join(f"(1 - ((gid >> {d - 1 - i}) & 1))" for i in range(d))
    limit = limits or f"({t.numerator} * (SELECT count(*) FROM p)) // {t.denominator}"
    return (
        bins_ctes(source, dims, xi, bounds)
        + f", q AS (SELECT grouping_id({bs}) AS gid, {bs}, count(*) AS n FROM c GROUP BY CUBE({bs}))"
        + f", u AS MATERIALIZED (SELECT {size} AS k, [x FOR x IN [{subs}] IF x IS NOT NULL] AS sub, [x FOR x IN [{held}] IF x IS NOT NULL] AS bins, [x FOR x IN [{items}] IF x IS NOT NULL] AS items, n"
        + f" FROM q WHERE {size} > 0 AND {whole} AND n > {limit}" + (f" AND {size} <= {max_k}" if max_k else "") + ")"
    )


def clusters_ctes() -> str:
    """CTEs over u: e (faces), r (reach), cl (k, sub, bins, n, cluster_id)."""
    return (
        "v AS (SELECT *, row_number() OVER (ORDER BY sub, bins) AS id FROM u)"
        ", x AS (SELECT id, sub, bins, unnest(range(1, len(bins) + 1)) AS j FROM v)"
        ", y AS (SELECT id, sub, [CASE WHEN i = j THEN bins[i] + 1 ELSE bins[i] END FOR i IN range(1, len(bins) + 1)] AS nb FROM x)"
        ", h AS (SELECT y.id AS a, v.id AS b FROM y JOIN v ON y.sub = v.sub AND y.nb = v.bins)"
        ", e AS (SELECT a, b FROM h UNION ALL SELECT b, a FROM h)"
        ", r(a, b) AS (SELECT id, id FROM v UNION SELECT r.a, e.b FROM r JOIN e ON r.b = e.a)"
        ", m AS (SELECT a AS id, min(b) AS low FROM r GROUP BY a)"
        ", cl AS (SELECT v.k, v.sub, v.bins, v.n, dense_rank() OVER (PARTITION BY v.sub ORDER BY m.low) - 1 AS cluster_id FROM v JOIN m USING (id))"
    )


def shown(k: str = "k", sub: str = "sub", bins: str = "bins") -> str:
    return f"CAST({k} AS BIGINT) AS k, array_to_string({sub}, ',') AS subspace, array_to_string({bins}, ',') AS bins"
