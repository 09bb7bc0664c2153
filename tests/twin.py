"""Plain-Python twins: cells are tuples with '*' for rolled-up values."""

from itertools import product

STAR = "*"


def counters(g, p, positions=None):
    pos = range(len(g)) if positions is None else positions
    s = sum(g[i] != STAR and p[i] != STAR and g[i] != p[i] for i in pos)
    a = sum(g[i] != STAR and p[i] == STAR for i in pos)
    b = sum(g[i] == STAR and p[i] != STAR for i in pos)
    return s, a, b


def relation(g, p):
    s, a, b = counters(g, p)
    if s == 0 and a == 0 and b:
        return "ancestor"
    if s == 0 and b == 0 and a:
        return "descendant"
    if s == 1 and a == 0 and b == 0:
        return "sibling"
    return None


def descendants(g, values):
    return product(*[(x,) if x != STAR else (STAR, *values) for x in g])


def tree_descendants(g, values):
    lead = next((i for i, x in enumerate(g) if x != STAR), len(g))
    return product(*[(STAR, *values) if i < lead else (x,) for i, x in enumerate(g)])


def cube(rows, m):
    """All cells of rows (dims..., value): {cell: [values]}."""
    out = {}
    for r in rows:
        for keep in product((0, 1), repeat=m):
            out.setdefault(tuple(r[i] if keep[i] else STAR for i in range(m)), []).append(r[m])
    return out
