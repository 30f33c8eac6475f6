"""The printed values of the worked example."""

import numpy as np

from nearspark.functions import params
from nearspark.operators import tree
from nearspark.plans.queries import examples


def test_signatures(spark):
    want3 = {"C": "6 2 4 4", "Mo": "4 0 4 0", "T": "7 2 5 6", "B": "6 2 7 6", "D": "2 2 0 4", "O": "6 0 4 4", "A": "4 0 6 4", "Mi": "4 4 6 0", "q": "2 2 1 4"}
    want6 = {"C": "40 12 34 12", "Mo": "32 32 48 0", "T": "46 47 50 15", "B": "60 46 58 46", "D": "8 12 2 12", "O": "40 8 32 8", "A": "48 40 56 40", "Mi": "48 48 60 48", "q": "12 14 2 12"}
    for k, want in ((3, want3), (6, want6)):
        got = {}
        for r in examples.signatures(examples.codes(examples.example(spark)), k).orderBy("tbl").collect():
            got.setdefault(r.name, []).append(str(r.key))
        assert {n: " ".join(x) for n, x in got.items()} == want


def test_votes_and_distance(spark, sf):
    coded = examples.codes(examples.example(spark))
    found = examples.votes(coded.where("name <> 'q'"), coded.where("name = 'q'"))
    votes = {(r.k, r.name): r.votes for r in found.collect()}
    assert votes[3, "D"] == 3 and votes[3, "C"] == 2 and votes[6, "D"] == 2 and votes[6, "C"] == 1
    assert [r.name for r in found.where("place = 1").collect()] == ["D", "D"]
    near = examples.gaps(coded).where("a = 'D' AND b = 'q'").first()
    assert (near.raw, near.cells) == (10.0, 1.0)


def test_good_and_bad_collisions(spark, sf):
    got = {(r.k, r.a, r.b): r.shared for k in (3, 6) for r in examples.shared(examples.codes(examples.example(spark)), k).collect()}
    assert got[3, "C", "O"] == 3 and got[3, "B", "C"] == 2
    assert (6, "B", "C") not in got and got[6, "C", "O"] == 1


def test_cover_and_cluster(spark, sf):
    names = [n for n, _, _ in examples.POINTS]
    cells = np.array([[x // examples.WIDTH, y // examples.WIDTH] for _, x, y in examples.POINTS])
    sets = tree.grow_cover(cells, np.arange(len(cells)), 1.9, 2.4, seeds=[names.index(own[0]) for own in examples.COVER])
    assert [{names[j] for j in own} for own in sets] == [set(own) for own in examples.COVER]
    counts = dict(zip(names, examples.in_balls(cells, np.ones(len(cells))), strict=True))
    assert counts == {"C": 3, "Mo": 2, "T": 2, "B": 2, "D": 3, "O": 3, "A": 3, "Mi": 2}


def test_cover_of_parts(spark, sf):
    """Every part is in one set, and the sets are a cover of all cells."""
    rows = examples.ex_cover(spark, sf).toPandas().merge(examples.codes(examples.parts(spark, sf)).toPandas(), on="name", how="outer")
    assert rows["cover_set"].notna().all() and rows["name"].is_unique
    cells = rows.drop_duplicates(["cx", "cy", "cover_set"])
    assert not cells.duplicated(["cx", "cy"]).any()
    where, own = cells[["cx", "cy"]].to_numpy(float), cells["cover_set"].to_numpy()
    left = np.ones(len(own), bool)
    for i in range(int(own.max()) + 1):  # a set is done when those around it that are left make it at most 1.9 times as large
        near = left & (np.min([tree.distances(where, c, 2) for c in where[own == i]], axis=0) <= 2.4)
        assert near.sum() <= 1.9 * (own == i).sum()
        left[own == i] = False


def test_parameters(spark, sf):
    plans = {(e, b): params.plan_b(8, *params.bits(1, 1 + e, 14), b) for e, b in examples._SETTINGS}
    got = {s: (p.k, p.l) for s, p in plans.items()}
    # the text prints 1 for the second l, where its own formula gives 1.573
    assert got == {(2.0, 4.0): (3, 1), (0.5, 4.0): (6, 2), (2.0, 1.0): (9, 2), (0.5, 1.0): (18, 4)}
    assert params.projected_dim(500, 0.25) == 1075 and params.projected_dim(10**6, 0.49) == 771
