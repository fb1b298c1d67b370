"""Small literal inputs and helpers shared by the tests."""

from __future__ import annotations

import random
from collections import Counter

from signedviews.plans.examples import EX5, EXAMPLES, STRAY, W2, W3, WY, WY_KEYED, case
from signedviews.plans.refmachine import TinyView
from signedviews.plans.terms import Update

__all__ = ["EX5", "EXAMPLES", "STRAY", "W2", "W3", "WY", "WY_KEYED", "case"]

TINY = {
    "w2": TinyView(("r1", "r2"), lambda a, b: a[1] == b[0], lambda a, b: (a[0],)),
    "wy": TinyView(("r1", "r2"), lambda a, b: a[1] == b[0], lambda a, b: (a[0], b[1])),
    "w3": TinyView(("r1", "r2", "r3"), lambda a, b, c: a[1] == b[0] and b[1] == c[0], lambda a, b, c: (a[0],)),
}
TINY["wyk"] = TINY["wy"]
KEYS = {"r1": lambda r: r[0], "r2": lambda r: r[1]}
VIEW_KEYS = {"r1": lambda t: t[0], "r2": lambda t: t[1]}

def updates_of(rows) -> list[Update]:
    return [Update(j, rel, sign, row) for j, (rel, sign, row) in enumerate(rows, 1)]


def bag(df) -> Counter:
    return Counter({tuple(r[c] for c in df.columns if c != "mult"): r["mult"] for r in df.collect()})


def random_case(view, seed: int, keyed: bool = False, n_updates: int = 7):
    """Random base rows and updates (deletes of rows that are there), and a random schedule."""
    rng = random.Random(seed)
    base, rows = {}, []
    key = {"r1": 0, "r2": 1}
    for n in view.names:
        base[n] = []
        for i in range(rng.randrange(0, 4)):
            row = (rng.randrange(3), rng.randrange(3))
            if keyed:
                row = (i, rng.randrange(3)) if n == "r1" else (rng.randrange(3), i)
            base[n].append(row)
    now = {n: list(base[n]) for n in view.names}
    for _ in range(n_updates):
        n = rng.choice(view.names)
        if now[n] and rng.random() < 0.45:
            row = rng.choice(now[n])
            now[n].remove(row)
            rows.append((n, -1, row))
        else:
            row = (rng.randrange(4), rng.randrange(3)) if n == "r1" else (rng.randrange(3), rng.randrange(4))
            if keyed and any(r[key[n]] == row[key[n]] for r in now[n]):
                continue
            now[n].append(row)
            rows.append((n, 1, row))
    k, ev, out = len(rows), 0, []
    for j in range(1, k + 1):
        ev = max(ev, j, rng.choice([j, min(k, j + rng.randrange(4)), k if rng.random() < 0.2 else j]))
        out.append(ev)
    return base, rows, out
