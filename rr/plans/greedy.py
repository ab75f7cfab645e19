"""DuckDB SQL of the parallel choice, as unrolled rounds over claims, and of reductions made with it."""

from __future__ import annotations


def choice(claims: str, rounds: int = 14, name: str = "g") -> str:
    """CTEs ending in <name>_win(p, v): the greedy choice among claims(p, v, x, mode), p being the priority.

    D and D, and S and S, go together on one x. Enough rounds must be given for nothing to be left.
    """
    blocked = "CASE mode WHEN 'D' THEN coalesce(least(mx, ms) < p, false) WHEN 'S' THEN coalesce(least(mx, md) < p, false) ELSE coalesce(least(md, mx, ms) < p, false) END"
    clash = "CASE c.mode WHEN 'D' THEN w.mode <> 'D' WHEN 'S' THEN w.mode <> 'S' ELSE true END"
    parts = [f"{name}0 AS MATERIALIZED ({claims})"]
    for i in range(rounds):
        o, n = f"{name}{i}", f"{name}{i + 1}"
        parts.append(f"{o}m AS MATERIALIZED (SELECT x, min(p) FILTER (mode = 'D') md, min(p) FILTER (mode = 'X') mx, min(p) FILTER (mode = 'S') ms FROM {o} GROUP BY x)")
        parts.append(f"{o}w AS MATERIALIZED (SELECT p, any_value(v) v FROM {o} JOIN {o}m USING (x) GROUP BY p HAVING NOT bool_or({blocked}))")
        parts.append(f"{o}t AS MATERIALIZED (SELECT DISTINCT x, mode FROM {o} SEMI JOIN {o}w USING (p))")
        parts.append(f"{o}d AS MATERIALIZED (SELECT p FROM {o}w UNION SELECT c.p FROM {o} c JOIN {o}t w ON c.x = w.x AND {clash})")
        parts.append(f"{n} AS MATERIALIZED (SELECT * FROM {o} ANTI JOIN {o}d USING (p))")
    union = " UNION ALL ".join(f"SELECT p, v FROM {name}{i}w" for i in range(rounds))
    return ", ".join(parts) + f", {name}_win AS MATERIALIZED ({union})"


def degrees(edges: str) -> str:
    return f"SELECT id, coalesce(i, 0) ind, coalesce(o, 0) outd FROM (SELECT src id FROM {edges} UNION SELECT dst FROM {edges}) LEFT JOIN (SELECT dst id, count(*) i FROM {edges} GROUP BY 1) USING (id) LEFT JOIN (SELECT src id, count(*) o FROM {edges} GROUP BY 1) USING (id)"


def relay_claims(edges: str, deg: str, seed: int = 42, head: str = "3", where: str = "true") -> str:
    prio = f"'{head}' || md5('{seed}:' || r.id) || ':' || r.id || ':3'"
    return f"SELECT {prio} p, r.id v, e.src || '>' || e.dst x, 'X' AS mode FROM {deg} r JOIN {edges} e ON e.src = r.id OR e.dst = r.id WHERE r.ind = 1 AND r.outd = 1 AND {where}"


def bypassed(edges: str, win: str) -> str:
    """Edges after the vertices of ``win`` (v) are bypassed, weights added."""
    return f"""SELECT src, dst, min(w) w FROM (SELECT src, dst, w FROM {edges} WHERE src NOT IN (SELECT v FROM {win}) AND dst NOT IN (SELECT v FROM {win})
        UNION ALL SELECT a.src, b.dst, a.w + b.w FROM {edges} a JOIN {win} z ON a.dst = z.v JOIN {edges} b ON b.src = z.v WHERE a.src <> b.dst) GROUP BY src, dst"""
