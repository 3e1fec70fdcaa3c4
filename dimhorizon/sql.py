"""SQL that DuckDB and Spark both read: definitions, and the threshold query by a bound over strong objects first (any part of the objects gives an upper bound)."""

from __future__ import annotations


def dom(v: str, u: str, d: int) -> str:
    return "(" + " AND ".join(f"{v}.x{k} <= {u}.x{k}" for k in range(d)) + " AND (" + " OR ".join(f"{v}.x{k} < {u}.x{k}" for k in range(d)) + "))"


def instance_sql(inst: str, d: int, product: str = "product({})") -> str:
    """product: how the dialect multiplies up a group."""
    return f"""SELECT i.oid, i.iid, i.p, i.p * coalesce(g.f, 1e0) AS p_sky_inst FROM {inst} i LEFT JOIN (
  SELECT oid, iid, {product.format('CASE WHEN abs(m) < 1e-12 THEN 0e0 ELSE m END')} AS f FROM (
    SELECT u.oid, u.iid, v.oid AS w, 1 - sum(v.p) AS m FROM {inst} u JOIN {inst} v ON v.oid <> u.oid AND {dom('v', 'u', d)} GROUP BY u.oid, u.iid, v.oid) GROUP BY oid, iid) g ON i.oid = g.oid AND i.iid = g.iid"""


def power_sql(inst: str, bounds: list[float]) -> str:
    return f"SELECT oid, sum(p * {' * '.join(f'({b}e0 - x{k})' for k, b in enumerate(bounds))}) AS power FROM {inst} GROUP BY oid"


def sky_sql(inst: str, d: int, threshold: float, bounds: list[float], strong: int = 300) -> str:
    """(oid, p_sky) of the members; inst is the query that makes the instances."""

    def over(some: str, them: str) -> str:
        return f"""SELECT i.oid, sum(i.p * coalesce(g.f, 1e0)) AS p_sky FROM {some} i LEFT JOIN (
    SELECT oid, iid, product(CASE WHEN abs(m) < 1e-12 THEN 0e0 ELSE m END) AS f FROM (
      SELECT u.oid, u.iid, v.oid AS w, 1 - sum(v.p) AS m FROM {some} u JOIN {them} v ON v.oid <> u.oid AND {dom('v', 'u', d)} GROUP BY u.oid, u.iid, v.oid) GROUP BY oid, iid) g
    ON i.oid = g.oid AND i.iid = g.iid GROUP BY i.oid"""

    return f"""WITH inst AS MATERIALIZED ({inst}),
strong AS MATERIALIZED (SELECT inst.* FROM inst JOIN (SELECT oid FROM ({power_sql('inst', bounds)}) ORDER BY power DESC, oid LIMIT {strong}) USING (oid)),
cand AS MATERIALIZED (SELECT inst.* FROM inst JOIN (SELECT oid FROM ({over('inst', 'strong')}) WHERE p_sky >= {threshold} - 1e-9) USING (oid)),
sky AS MATERIALIZED (SELECT oid, p_sky FROM ({over('cand', 'inst')}) WHERE p_sky >= {threshold})
"""


def members_sql(*args, **kw) -> str:
    return sky_sql(*args, **kw) + "SELECT oid, round(p_sky, 6) AS p_sky FROM sky"


def regions_sql(boxes: str, threshold: float, bound: float, q: int = 16, strong: int = 300, kind: str = "uniform") -> str:
    """The same for boxes (oid, a0, a1, b0, b1) of uniform or triangular density in two dimensions on the fixed points."""
    steps = (0.7548776662466927, 0.5698402909980532)

    def below(t: str) -> str:
        t = f"least(1e0, greatest(0e0, {t}))"
        return t if kind == "uniform" else f"(CASE WHEN {t} < 0.5e0 THEN 2 * {t} * {t} ELSE 1 - 2 * (1 - {t}) * (1 - {t}) END)"

    def weight(t: str) -> str:
        return "1e0" if kind == "uniform" else f"(CASE WHEN {t} < 0.5e0 THEN 4 * {t} ELSE 4 * (1 - {t}) END)"

    def over(points: str, them: str) -> str:
        share = " * ".join(below(f"(u.u{k} - v.a{k}) / (v.b{k} - v.a{k})") for k in range(2))
        return f"""SELECT u.oid, sum(u.w * coalesce(g.f, 1e0)) / {q} AS p_sky FROM {points} u LEFT JOIN (
    SELECT u.oid, u.j, product(CASE WHEN abs(1 - {share}) < 1e-12 THEN 0e0 ELSE 1 - {share} END) AS f FROM {points} u JOIN {them} v ON u.oid <> v.oid AND v.a0 < u.u0 AND v.a1 < u.u1 GROUP BY u.oid, u.j) g
    ON u.oid = g.oid AND u.j = g.j GROUP BY u.oid"""

    frac = [f"(0.5e0 + j * {g}e0 - floor(0.5e0 + j * {g}e0))" for g in steps]
    return f"""WITH box AS MATERIALIZED ({boxes}),
pts AS MATERIALIZED (SELECT oid, j, a0 + (b0 - a0) * {frac[0]} AS u0, a1 + (b1 - a1) * {frac[1]} AS u1, {weight(frac[0])} * {weight(frac[1])} AS w FROM box, (SELECT unnest(range(1, {q + 1})) AS j)),
strong AS MATERIALIZED (SELECT * FROM box ORDER BY ({bound}e0 - (a0 + b0) / 2) * ({bound}e0 - (a1 + b1) / 2) DESC, oid LIMIT {strong}),
few AS MATERIALIZED (SELECT pts.* FROM pts JOIN (SELECT oid FROM ({over('pts', 'strong')}) WHERE p_sky >= {threshold} - 1e-9) USING (oid)),
sky AS MATERIALIZED (SELECT oid, p_sky FROM ({over('few', 'box')}) WHERE p_sky >= {threshold})
SELECT oid, round(p_sky, 6) AS p_sky FROM sky"""
