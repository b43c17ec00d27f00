"""DuckDB SQL of the methods, with a fixed number of rounds written out as chained tables."""

from __future__ import annotations

from dataclasses import dataclass, field


@dataclass
class Chain:
    """Common table expressions in order; ``select`` closes them with a last query."""

    parts: list[str] = field(default_factory=list)
    count: int = 0

    def add(self, sql: str, name: str | None = None) -> str:
        self.count += 1
        name = name or f"c{self.count}"
        self.parts.append(f"{name} AS MATERIALIZED ({sql})")
        return name

    def select(self, sql: str) -> str:
        return "WITH " + ",\n".join(self.parts) + "\n" + sql


def share(c: Chain, table: str, key: str, value: str = "s", by: str = "k") -> str:
    return c.add(f"SELECT {key}, {by}, CASE WHEN SUM({value}) OVER (PARTITION BY {by}) > 0 THEN {value} / SUM({value}) OVER (PARTITION BY {by}) ELSE 0 END AS p FROM {table}")


def simple_rank(c: Chain, links: str, lab: str) -> str:
    return share(c, c.add(f"SELECT l.y, b.k, SUM(l.w)::DOUBLE AS s FROM {links} l JOIN {lab} b USING (x) GROUP BY 1, 2"), "y")


def within(c: Chain, links: str, lab: str) -> str:
    return share(c, c.add(f"SELECT l.x, b.k, SUM(l.w)::DOUBLE AS s FROM {links} l JOIN {lab} b USING (x) GROUP BY 1, 2"), "x")


def clusters(k: int) -> str:
    return f"(SELECT range AS k FROM range({k}))"


def authority(c: Chain, links: str, lab: str, k: int, alpha: float, rounds: int, peers: str | None = None, start: str = "uniform") -> tuple[str, str]:
    """Tables of (y, k, p) and of (x, k, p) after ``rounds``."""
    if start == "simple":
        state = simple_rank(c, links, lab)
    else:
        state = c.add(f"SELECT y, k, 1.0 / (SELECT COUNT(DISTINCT y) FROM {links}) AS p FROM (SELECT DISTINCT y FROM {links}), {clusters(k)}")
    rin = ""
    for _ in range(rounds):
        rin = share(c, c.add(f"SELECT l.x, b.k, SUM(l.w * r.p) AS s FROM {links} l JOIN {lab} b USING (x) JOIN {state} r ON r.y = l.y AND r.k = b.k GROUP BY 1, 2"), "x")
        new = c.add(f"SELECT l.y, r.k, SUM(l.w * r.p) AS s FROM {links} l JOIN {rin} r USING (x) GROUP BY 1, 2")
        if alpha < 1 and peers:
            inflow = c.add(f"SELECT q.y1 AS y, r.k, SUM(q.w * r.p) AS s FROM {peers} q JOIN {state} r ON r.y = q.y2 GROUP BY 1, 2")
            new = c.add(f"SELECT COALESCE(a.y, b.y) AS y, COALESCE(a.k, b.k) AS k, {alpha} * COALESCE(a.s, 0) + {1 - alpha} * COALESCE(b.s, 0) AS s FROM {new} a FULL JOIN {inflow} b ON a.y = b.y AND a.k = b.k")
        state = share(c, new, "y")
    return state, rin


def propagate(c: Chain, links: str, pky: str, k: int) -> str:
    g = c.add(f"SELECT l.x, r.k, SUM(l.w * r.p) AS s FROM {links} l JOIN {pky} r USING (y) GROUP BY 1, 2")
    full = c.add(f"SELECT t.x, t.k, COALESCE(g.s, 0) AS s FROM (SELECT x, k FROM (SELECT DISTINCT x FROM {links}), {clusters(k)}) t LEFT JOIN {g} g ON g.x = t.x AND g.k = t.k")
    return share(c, full, "x")


def joint(c: Chain, links: str, pkx: str, pky: str) -> str:
    return c.add(f"SELECT l.x, l.y, l.w, p.k, q.p * p.p AS a FROM {links} l JOIN {pky} p USING (y) JOIN {pkx} q ON q.x = l.x AND q.k = p.k WHERE q.p * p.p > 0")


def uniform_prior(c: Chain, k: int) -> str:
    return c.add(f"SELECT k, 1.0 / {k} AS p FROM {clusters(k)}")


def posterior(c: Chain, both: str, prior: str) -> str:
    return c.add(f"SELECT x, y, w, k, v / SUM(v) OVER (PARTITION BY x, y) AS p, SUM(v) OVER (PARTITION BY x, y) AS z FROM (SELECT j.x, j.y, j.w, j.k, j.a * u.p AS v FROM {both} j JOIN {prior} u USING (k)) WHERE v > 0")


def em(c: Chain, both: str, k: int, rounds: int, start: str | None = None) -> list[str]:
    """Prior before the first round and after each."""
    priors = [start or uniform_prior(c, k)]
    for _ in range(rounds):
        post = posterior(c, both, priors[-1])
        sums = c.add(f"SELECT k, SUM(w * p) AS s FROM {post} GROUP BY k")
        priors.append(c.add(f"SELECT t.k, COALESCE(s.s, 0) / (SELECT SUM(s) FROM {sums}) AS p FROM {clusters(k)} t LEFT JOIN {sums} s USING (k)"))
    return priors


def coefficients(c: Chain, pkx: str, prior: str, k: int, block: int = 0, weight: float = 1.0) -> str:
    return c.add(
        f"SELECT x, {block} AS b, k, {weight} * CASE WHEN SUM(v) OVER (PARTITION BY x) > 0 THEN v / SUM(v) OVER (PARTITION BY x) ELSE 1.0 / {k} END AS v FROM (SELECT q.x, q.k, q.p * u.p AS v FROM {pkx} q JOIN {prior} u USING (k))"
    )


def centres(c: Chain, coef: str, lab: str) -> str:
    return c.add(f"SELECT l.k AS c, f.b, f.k, AVG(f.v) AS v FROM {coef} f JOIN {lab} l USING (x) GROUP BY 1, 2, 3")


def distances(c: Chain, coef: str, centre: str) -> str:
    return c.add(
        f"SELECT f.x, m.c, 1 - SUM(f.v * m.v) / (SQRT(SUM(f.v * f.v)) * SQRT(SUM(m.v * m.v))) AS d FROM {coef} f JOIN {centre} m ON m.b = f.b AND m.k = f.k GROUP BY 1, 2"
    )


def assign(c: Chain, dist: str) -> str:
    return c.add(f"SELECT x, c AS k FROM (SELECT x, c, ROW_NUMBER() OVER (PARTITION BY x ORDER BY ROUND(d, 9), c) AS r FROM {dist}) WHERE r = 1")


def modulo_labels(c: Chain, links: str, k: int) -> str:
    return c.add(f"SELECT x, x % {k} AS k FROM (SELECT DISTINCT x FROM {links})")


@dataclass
class Steps:
    """Names of the tables of one outer round (of the first attribute type where there are several)."""

    lab: str
    pky: str = ""
    pkx: str = ""
    both: str = ""
    priors: list[str] = field(default_factory=list)
    coef: str = ""
    centre: str = ""
    dist: str = ""


def refine(c: Chain, links: list[str], k: int, rounds: int, lab: str, em_rounds: int = 5, ranker: str = "simple", alpha: float = 0.95, rank_rounds: int = 3, peers: str | None = None, weights: list[float] | None = None, by: str = "centre") -> tuple[str, list[Steps]]:
    """Labels after ``rounds`` outer rounds, without restarts or early stops, and the tables of each round."""
    seen = []
    for _ in range(rounds):
        s, coefs = Steps(lab), []
        for b, net in enumerate(links):
            pky = simple_rank(c, net, lab) if ranker == "simple" else authority(c, net, lab, k, alpha, rank_rounds, peers)[0]
            pkx = propagate(c, net, pky, k)
            both = joint(c, net, pkx, pky)
            priors = em(c, both, k, em_rounds)
            coefs.append(coefficients(c, pkx, priors[-1], k, b, (weights or [1.0] * len(links))[b]))
            if b == 0:
                s.pky, s.pkx, s.both, s.priors = pky, pkx, both, priors
        s.coef = coefs[0]
        if len(coefs) > 1:
            every = c.add(" UNION ".join(f"SELECT x FROM {f}" for f in coefs))
            fill = " UNION ALL ".join(f"SELECT e.x, {b} AS b, t.k, COALESCE(f.v, {(weights or [1.0] * len(links))[b]} / {k}) AS v FROM {every} e CROSS JOIN {clusters(k)} t LEFT JOIN {f} f ON f.x = e.x AND f.k = t.k" for b, f in enumerate(coefs))
            s.coef = c.add(fill)
        s.centre = centres(c, s.coef, lab)
        s.dist = distances(c, s.coef, s.centre)
        seen.append(s)
        if by == "coefficient":
            lab = c.add(f"SELECT x, k FROM (SELECT x, k, ROW_NUMBER() OVER (PARTITION BY x ORDER BY ROUND(v, 9) DESC, k) AS r FROM {s.coef}) WHERE r = 1")
        else:
            lab = assign(c, s.dist)
    return lab, seen
