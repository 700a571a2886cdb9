import random

import pandas as pd
import pytest

from netknn import catalog
from netknn.operators.graphkernel import Compact, distances, landmarks, two_sided


def test_landmarks_leave_distances_as_they_are():
    rnd = random.Random(4)
    rows = [(rnd.randrange(40), rnd.randrange(40), rnd.randint(1, 9)) for _ in range(70)] + [(100, 101, 4), (101, 102, 5)]
    g = Compact.of(pd.DataFrame(rows, columns=["a", "b", "len"]))
    marks = landmarks(g)
    far = [distances(g, n) for n in range(len(g.ids))]
    for _ in range(400):
        left = [(rnd.randrange(len(g.ids)), rnd.randrange(6)) for _ in range(2)]
        right = [(rnd.randrange(len(g.ids)), rnd.randrange(6)) for _ in range(2)]
        ways = [d + e + far[n][m] for n, d in left for m, e in right if far[n][m] >= 0]
        assert two_sided(g, left, right, None, marks)[0] == two_sided(g, left, right, None)[0] == (min(ways) if ways else None)


def test_landmarks_keep_the_search_to_the_way():
    side = 40
    rows = [(r * side + c, r * side + c + s, 2 + (c if s == 1 else r) % 5) for r in range(side) for c in range(side) for s in (1, side) if (c < side - 1 if s == 1 else r < side - 1)]
    g = Compact.of(pd.DataFrame(rows, columns=["a", "b", "len"]))
    dist, seen = two_sided(g, [(2 * side + 3, 0)], [(33 * side + 36, 0)], None, landmarks(g))
    assert dist == distances(g, 2 * side + 3)[33 * side + 36] and seen < 200


def test_balls_need_no_index(spark, monkeypatch):
    def index(*args, **options):
        pytest.fail("the sizes of balls need no stored distances")

    monkeypatch.setattr(catalog.Lab, "index", index)
    assert catalog.QUERIES["ball_sizes"](spark, "/root/testdata/sf0.001").count() > 0
