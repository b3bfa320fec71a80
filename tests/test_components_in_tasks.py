"""Components of groups in tasks equal those by rounds, at any bound on what a task takes."""

import random

import numpy as np
import pytest

from spgraph import components


@pytest.mark.parametrize("most", [0, 25, 1000])
def test_groups_in_tasks_equal_rounds(spark, most):
    rnd = random.Random(most)
    edges = [(f"t{g}", rnd.randrange(60), rnd.randrange(60)) for g in range(9) for _ in range(g * 6)] + [("t1", None, 3), ("t2", 4, 4)]
    people = [(f"t{g}", v) for g in range(10) for v in range(60)]
    e, p = spark.createDataFrame(edges, "tag string, i long, j long"), spark.createDataFrame(people, "tag string, v long")
    want = sorted(map(tuple, components.hook_shortcut(e, p, ["tag"]).collect()))
    assert sorted(map(tuple, components.by_group(e, p, "tag", most).collect())) == want


def test_smallest_of_a_long_path():
    order = np.random.default_rng(1).permutation(3000)
    ids, comp = components.smallest(order[:-1], order[1:])
    assert (ids == np.arange(3000)).all() and (comp == 0).all()
