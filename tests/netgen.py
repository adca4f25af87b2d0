"""Random small networks and plain-Python versions of the methods."""

import random

from chanreach.operators.network import InteractionNetwork


def contacts(seed: int, nodes: int = 7, m: int = 25, times: int = 40, distinct: bool = True) -> list[tuple[int, int, int, int]]:
    rng = random.Random(seed)
    ts = sorted(rng.sample(range(1, times + 1), m) if distinct else [rng.randint(1, times) for _ in range(m)])
    return [(i + 1, rng.randrange(nodes), rng.randrange(nodes), t) for i, t in enumerate(ts)]


def network(spark, rows, tie="strict") -> InteractionNetwork:
    return InteractionNetwork(spark.createDataFrame(rows, "iid long, src long, dst long, t long"), tie)


def channels(rows, omega, tie="strict"):
    """All (src, dst, start, end) by depth-first search."""
    out = []

    def go(first, last):
        out.append((first[1], last[2], first[3], last[3]))
        for c in rows:
            later = c[3] > last[3] or (tie == "rank" and c[3] == last[3] and c[0] > last[0])
            if c[1] == last[2] and later and c[3] - first[3] < omega:
                go(first, c)

    for c in rows:
        go(c, c)
    return out


def summary(rows, omega, tie="strict"):
    best = {}
    for u, v, _, e in channels(rows, omega, tie):
        best[u, v] = min(e, best.get((u, v), e))
    return best


def cascade(rows, seeds, omega):
    """Active nodes at p = 1 with clocks set at every sending."""
    active = {}
    for i in sorted({r[3] for r in rows}):
        now = [r for r in rows if r[3] == i]
        new = {}
        for _, u, v, t in now:
            o = t if u in seeds else active.get(u)
            if u in seeds:
                new[u] = t
            if o is not None and t - o <= omega:
                new[v] = max(o, new.get(v, o))
        for v, o in new.items():
            active[v] = max(o, active.get(v, o))
    return set(active)
