"""Brute force by the definitions, for small contexts."""

from __future__ import annotations

import random
from itertools import combinations

from itemlattice.plans.context import Context


def context(spark, objects: dict) -> Context:
    return Context(spark.createDataFrame([(o, i) for o, items in objects.items() for i in items] or [], "oid long, item string"), "test")


def supports(objects: dict) -> dict:
    """Support of every itemset that occurs, the empty one aside."""
    items = sorted({i for x in objects.values() for i in x})
    found = {}
    for k in range(1, len(items) + 1):
        for s in combinations(items, k):
            if n := sum(set(s) <= set(x) for x in objects.values()):
                found[s] = n
    return found


def closure(objects: dict, s) -> tuple:
    own = [set(x) for x in objects.values() if set(s) <= set(x)]
    return tuple(sorted(set.intersection(*own))) if own else None


def closed(objects: dict, least: int) -> dict:
    return {",".join(s): n for s, n in supports(objects).items() if n >= least and closure(objects, s) == s}


def frequent(objects: dict, least: int) -> dict:
    return {",".join(s): n for s, n in supports(objects).items() if n >= least}


def random_objects(seed: int) -> dict:
    r = random.Random(seed)
    n, m, density = r.randint(1, 12), r.randint(1, 7), r.choice([0.3, 0.5, 0.7, 0.85])
    found = {o: [i for i in "ABCDEFG"[:m] if r.random() < density] for o in range(n)}
    return {o: x for o, x in found.items() if x}


def rows(df, *columns) -> dict:
    return {r[columns[0]]: r[columns[1]] for r in df.select(*columns).collect()}
