import itertools
import math
import random
from collections import Counter

import pytest

from sensegroup.operators import metrics

CASES = [
    ("1111222333", "aaabbbbcca", (0.8, 0.8, 0.8, 0.639032, 1.0889, 1.05492, 0.596162)),
    ("1111122222", "aaaabbbbbb", (0.9, 0.9, 0.9, 0.42281, 0.693147, 0.673012, 0.618977)),
    ("1111", "aabb", (0.5, 1, 0.666667, 0, 0, 0.693147, 0)),
    ("1234", "aabb", (1, 0.5, 0.666667, 0.693147, 1.386294, 0.693147, 0.666667)),
    ("1111", "aaaa", (1, 1, 1, 0, 0, 0, 1)),
]


def plain(clusters, labels):
    n, cells = len(clusters), Counter(zip(clusters, labels))
    of_c, of_l = Counter(clusters), Counter(labels)
    p = sum(max(v for (c, _), v in cells.items() if c == k) for k in of_c) / n
    i = sum(max(v for (_, x), v in cells.items() if x == k) for k in of_l) / n
    mi = sum(v / n * math.log(n * v / (of_c[c] * of_l[x])) for (c, x), v in cells.items())
    h = [-sum(v / n * math.log(v / n) for v in of.values()) for of in (of_c, of_l)]
    return p, i, 2 * p * i / (p + i), mi, *h, mi / (sum(h) / 2) if sum(h) else 1.0


def frames(spark, clusters, labels):
    a = spark.createDataFrame([(1, i, ord(c)) for i, c in enumerate(clusters)], "query_id long, item_id long, cluster_id long")
    return a, spark.createDataFrame([*enumerate(labels)], "item_id long, label string")


@pytest.mark.parametrize("clusters, labels, want", CASES)
def test_worked_values(spark, clusters, labels, want):
    r = metrics.scores(*frames(spark, clusters, labels)).first()
    got = (r.purity, r.inv_purity, r.f1, r.mi, r.h_c, r.h_l, r.nmi)
    assert got[: len(want)] == pytest.approx(want, abs=2e-6)
    assert got == pytest.approx(plain(clusters, labels), abs=1e-9)


def test_random_partitions_against_the_plain_form(spark):
    rng = random.Random(3)
    for n, k in itertools.product((3, 17, 40), (2, 5)):
        clusters, labels = ["".join(rng.choice("abcdefg"[:k]) for _ in range(n)) for _ in range(2)]
        r = metrics.scores(*frames(spark, clusters, labels)).first()
        assert (r.purity, r.inv_purity, r.f1, r.mi, r.h_c, r.h_l, r.nmi) == pytest.approx(plain(clusters, labels), abs=1e-9)
        assert 0 <= r.nmi <= 1 + 1e-9 and min(r.purity, r.inv_purity) - 1e-9 <= r.f1 <= max(r.purity, r.inv_purity) + 1e-9


def test_misplaced_and_unlabelled(spark):
    a, gold = frames(spark, "1112", "aabb")
    assert [r.item_id for r in metrics.misplaced(a, gold).collect()] == [2]
    gold = spark.createDataFrame([(0, "a"), (1, None)], "item_id long, label string")
    assert metrics.contingency(a, gold).count() == 1
