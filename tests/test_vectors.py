import random
from decimal import ROUND_HALF_UP, Decimal

from treeseek.sources import ontology


def brute(rows, most):
    """Vectors' nearest ones from the definition."""
    out = set()
    for x, label, a in rows:
        near = []
        for y, other, b in rows:
            if x != y and label is not None and label == other:
                known = a is not None and b is not None and len(a) == len(b) and None not in a and None not in b
                sim = 0.0
                for p, q in zip(a or (), b or (), strict=False) if known else ():
                    sim += p * q
                near.append((not known, -float(Decimal(repr(sim)).quantize(Decimal("0.000001"), ROUND_HALF_UP)), y))
        out |= {(x, y, r) for r, (_, _, y) in enumerate(sorted(near)[:most], 1)}
    return out


def test_nearest_vectors_by_blocks(spark, monkeypatch):
    """Blocks, exact copies, near copies, ties, missing values and other lengths give what all pairs give."""
    rng = random.Random(4)
    base = [[rng.choice([-1.0, -0.5, 0.25, 0.5, 1.0, 2.0]) for _ in range(6)] for _ in range(12)]
    rows = [(i, i % 3, list(rng.choice(base))) for i in range(120)]
    rows += [(200 + i, 1, [v + rng.choice([0, 2**-22]) for v in base[0]]) for i in range(40)]
    rows += [(300, 0, None), (301, 0, None), (302, 2, [1.0, None, 0.0, 0.0, 0.0, 0.0]), (303, 2, [1.0]), (304, 2, [2.0]), (305, 7, []), (306, 7, []), (307, 8, [1.0]), (308, None, base[1]), (309, None, base[1])]
    monkeypatch.setattr(ontology, "VECTOR_BLOCK", 16)
    found = ontology.nearest(spark.createDataFrame(rows, "vec_id long, label int, e array<float>").selectExpr("vec_id", "label", "if(exists(e, x -> x is null), null, e) as e"), 3)
    assert {(r.x, r.y, r["rank"]) for r in found.collect()} == brute(rows, 3)
    assert "CartesianProduct" not in (plan := found._jdf.queryExecution().executedPlan().toString()) and "Join" not in plan
