"""The hand-made pair of relations, and random ones."""

import random

R1 = {1: [1, 9], 2: [2, 3], 3: [], 4: [1, 2, 3], 5: [17], 6: [4]}
R2 = {10: [1, 2], 20: [1, 2, 3, 4], 30: [9, 17], 40: [], 50: [1, 2, 3, 9]}
PAIRS = {(1, 50), (2, 20), (2, 50), (3, 10), (3, 20), (3, 30), (3, 40), (3, 50), (4, 20), (4, 50), (5, 30), (6, 20)}
FALSE_DROPS = {(1, 10), (1, 20), (1, 30), (5, 10), (5, 20), (5, 50)}


def rel(spark, sets, kind="bigint"):
    return spark.createDataFrame(list(sets.items()), f"id long, elems array<{kind}>")


def rows(df):
    return {tuple(r) for r in df.collect()}


def brute(a, b, test=lambda x, y: x <= y):
    clean = lambda v: None if v is None else {e for e in v if e is not None}
    return {(i, j) for i, x in a.items() for j, y in b.items() if x is not None and y is not None and test(clean(x), clean(y))}


def random_sets(n, most, universe, seed, first=0):
    r = random.Random(seed)
    return {first + i: r.sample(range(-universe // 4, universe), r.randint(0, most)) for i in range(n)}
