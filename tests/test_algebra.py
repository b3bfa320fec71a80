"""Operations of the algebra against dense Python matrices."""

import random

import pytest

from spgraph.functions import semiring as sr
from spgraph.operators import algebra as al
from spgraph.plans import ir

N = 7


def make(spark, seed, kind="long"):
    rnd = random.Random(seed)
    cells = {(i, j): rnd.randrange(-2, 4) for i in range(N) for j in range(N) if rnd.random() < 0.4}
    return al.build_local(spark, [(i, j, x) for (i, j), x in cells.items()]), cells


def cells_of(m):
    return {tuple(r)[:-1] if not m.pattern else tuple(r): (r[-1] if not m.pattern else True) for r in m.df.select(*m.at, *([] if m.pattern else ["x"])).collect()}


ADD = {"plus": lambda xs: sum(xs), "min": min, "bor": lambda xs: __import__("functools").reduce(lambda a, b: a | b, xs)}
CASES = [(sr.plus_times, "plus", lambda x, y: x * y), (sr.min_plus, "min", lambda x, y: x + y), (sr.min_first, "min", lambda x, y: x), (sr.min_second, "min", lambda x, y: y), (sr.bor_second, "bor", lambda x, y: y), (sr.plus_pair, "plus", lambda x, y: 1)]


def dense_product(a, b, add, mul):
    found = {}
    for (i, k), x in a.items():
        for (k2, j), y in b.items():
            if k == k2:
                found.setdefault((i, j), []).append(mul(x, y))
    return {c: ADD[add](v) for c, v in found.items()}


@pytest.mark.parametrize(("ring", "add", "mul"), CASES, ids=[c[0].name for c in CASES])
def test_products(spark, ring, add, mul):
    (a, da), (b, db), (m, dm) = make(spark, 1), make(spark, 2), make(spark, 3)
    want = dense_product(da, db, add, mul)
    assert cells_of(al.matmul(a, b, ring)) == want
    assert cells_of(al.matmul(a, b, ring, mask=m)) == {c: v for c, v in want.items() if c in dm}
    assert cells_of(al.matmul(a, b, ring, mask=m, complement=True)) == {c: v for c, v in want.items() if c not in dm}
    u, du = al.build_local(spark, [(0, 5), (3, 2)]), {(0, 0): 5, (0, 3): 2}
    assert cells_of(al.vecmat(u, a, ring)) == {(j,): v for (_, j), v in dense_product(du, da, add, mul).items()}
    tu = {(k, 0): v for (_, k), v in du.items()}
    assert cells_of(al.matvec(a, u, ring)) == {(i,): v for (i, _), v in dense_product(da, tu, add, mul).items()}


def test_boolean_semirings_agree(spark):
    a, da = make(spark, 4)
    p = a.to_pattern()
    truth = al.matrix(p.with_values())
    want = {c for c in dense_product(da, da, "plus", lambda x, y: 1)}
    for ring in (sr.any_pair, sr.lor_land, sr.lor_first, sr.lor_second):
        side = p if ring.pattern else truth
        assert set(cells_of(al.matmul(side, side, ring))) == want


def test_element_wise(spark):
    (a, da), (b, db) = make(spark, 5), make(spark, 6)
    for op, f in (("plus", lambda x, y: x + y), ("minus", lambda x, y: x - y), ("min", min), ("second", lambda x, y: y)):
        assert cells_of(al.union(a, b, op)) == {c: f(da[c], db[c]) if c in da and c in db else da.get(c, db.get(c)) for c in da | db}
        assert cells_of(al.intersect(a, b, op)) == {c: f(da[c], db[c]) for c in da if c in db}
    assert cells_of(al.intersect(a, b, "safe_div")) == {c: (0.0 if db[c] == 0 else da[c] / db[c]) for c in da if c in db}


def test_masks_and_writes(spark):
    (old, d_old), (new, d_new), (m, dm) = make(spark, 7), make(spark, 8), make(spark, 9)
    valued = {c for c, x in dm.items() if x != 0}
    for structural, inside in ((True, set(dm)), (False, valued)):
        for complement in (False, True):
            within = lambda c, inside=inside, complement=complement: (c in inside) != complement
            plain = {c: x for c, x in d_old.items() if not within(c)} | {c: x for c, x in d_new.items() if within(c)}
            assert cells_of(al.write(old, new, m, complement, structural)) == plain
            added = {c: d_old.get(c, 0) + d_new.get(c, 0) for c in set(d_old) | set(d_new) if within(c)} | {c: x for c, x in d_old.items() if not within(c)}
            assert cells_of(al.write(old, new, m, complement, structural, accum="plus")) == added
    assert cells_of(al.write(old, new, m, replace_=True)) == {c: x for c, x in d_new.items() if c in dm}
    assert cells_of(al.assign_scalar(old, m, 9)) == d_old | dict.fromkeys(dm, 9)


def test_parts_and_values(spark):
    a, da = make(spark, 10)
    rows, columns = al.vector(spark.createDataFrame([(1,), (2,), (5,)], "i long")), al.vector(spark.createDataFrame([(0,), (5,)], "i long"))
    assert cells_of(al.submatrix(a, rows, columns)) == {c: x for c, x in da.items() if c[0] in (1, 2, 5) and c[1] in (0, 5)}
    number = {1: 0, 2: 1, 5: 2}, {0: 0, 5: 1}
    assert cells_of(al.submatrix(a, rows, columns, relabel=True)) == {(number[0][i], number[1][j]): x for (i, j), x in da.items() if i in number[0] and j in number[1]}
    assert cells_of(al.row(a, 2)) == {(j,): x for (i, j), x in da.items() if i == 2}
    assert cells_of(al.column(a, 3)) == {(i,): x for (i, j), x in da.items() if j == 3}
    some = next(iter(da))
    assert al.element(a, *some) == da[some] and al.element(a, 99, 99) is None
    assert cells_of(al.apply(a, "popcount")) == {c: (x % (1 << 64)).bit_count() for c, x in da.items()}
    assert cells_of(al.select(a, "ge", 1)) == {c: x for c, x in da.items() if x >= 1}
    assert cells_of(al.select(a, "nonzero")) == {c: x for c, x in da.items() if x}
    assert cells_of(al.select(a, "upper")) == {c: x for c, x in da.items() if c[0] < c[1]}
    assert cells_of(al.reduce_rows(a, "max")) == {(i,): max(x for (k, _), x in da.items() if k == i) for i in {c[0] for c in da}}
    assert al.reduce_all(a, "plus").first().x == sum(da.values())
    assert cells_of(al.transpose(a)) == {(j, i): x for (i, j), x in da.items()}
    assert cells_of(al.build_local(spark, [(0, 0, 2), (0, 0, 5), (1, 0, 1)], dup="max")) == {(0, 0): 5, (1, 0): 1}


def test_rewrites_change_plans_not_results(spark):
    (a, da), (b, _) = make(spark, 11), make(spark, 12)
    pick = al.vector(spark.createDataFrame([(0,), (2,), (3,), (6,)], "i long"))
    d, pa = ir.diag(pick), ir.leaf(a.to_pattern())
    induced = ir.matmul(ir.matmul(d, pa, sr.lor_land), d, sr.lor_land)
    lean = ir.rewrite(induced)
    assert ir.show(lean) == "restrict[j](restrict[i](leaf))"
    inside = {c for c in da if {c[0], c[1]} <= {0, 2, 3, 6}}
    assert set(cells_of(ir.lower(lean))) == inside
    masked = ir.mask(ir.matmul(ir.leaf(a), ir.leaf(b), sr.plus_times), ir.leaf(a))
    pushed = ir.rewrite(masked)
    assert pushed.op == "matmul" and "mask" in pushed.args
    assert cells_of(ir.lower(masked)) == cells_of(ir.lower(pushed))
    both = ir.mask(masked, ir.leaf(b))
    assert cells_of(ir.lower(ir.rewrite(both))) == cells_of(ir.lower(both)) == {c: x for c, x in cells_of(ir.lower(masked)).items() if c in cells_of(b)}
    but = ir.mask(masked, ir.leaf(b), complement=True)
    assert cells_of(ir.lower(ir.rewrite(but))) == cells_of(ir.lower(but)) == {c: x for c, x in cells_of(ir.lower(masked)).items() if c not in cells_of(b)}
    twice = ir.transpose(ir.transpose(ir.leaf(a)))
    assert ir.rewrite(twice).op == "leaf" and cells_of(ir.lower(ir.rewrite(twice))) == da
    rowed = ir.matmul(d, ir.matmul(ir.leaf(a), ir.leaf(b), sr.plus_times), sr.plus_times)
    assert cells_of(ir.lower(ir.rewrite(rowed))) == {c: x for c, x in cells_of(al.matmul(a, b, sr.plus_times)).items() if c[0] in (0, 2, 3, 6)}
    plan = ir.lower(lean).df._jdf.queryExecution().executedPlan().toString()
    assert "LeftSemi" in plan and "Cartesian" not in plan
