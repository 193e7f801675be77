"""Conditions, closure, classes, asymmetry, reductions, participants, cost: no Spark job."""

import pytest

from chronofrag.operators import algebra
from chronofrag.plans import cost
from chronofrag.plans.classify import QueryClass, asymmetric, classify, join_graph
from chronofrag.plans.closure import close
from chronofrag.plans.participate import participation
from chronofrag.plans.predicates import Conj, Diff, Equal, times
from chronofrag.plans.reduce import Reduction, redundant
from chronofrag.sources.fragments import Bounds, equal_width, explicit, homogeneous

X, Y, Z = times("x"), times("y"), times("z")
NOW = 1200


def closed(*atoms, names=("x", "y"), now=NOW):
    return close(Conj.of(*atoms), names, now)


def test_month_bounds_of_a_containment():
    """A contained tuple before 1985 that ends after 1987, in months since 1900: the container's bounds follow."""
    before, after = 85 * 12, 87 * 12
    c = closed(algebra.contain(), (Y.ts < before + 1), (Y.te > after - 1))
    assert c.upper("y", "ts") == before and c.lower("y", "te") == after
    assert c.upper("x", "ts") == before - 1 and c.lower("x", "te") == after + 1


def test_participants_in_months():
    """One side starts in a year, the other in the next: one year joins, one operand replicates nothing."""
    c = closed(algebra.intersect(), (X.ts >= 86 * 12), (X.ts < 87 * 12), (Y.ts >= 85 * 12), (Y.ts < 86 * 12))
    p = participation(c, {"x": "ts", "y": "ts"}, Reduction(frozenset(), "ts"))
    assert p.join == (86 * 12, 87 * 12)
    assert p.replication == {"x": None, "y": (85 * 12, 86 * 12)}


def test_participants_in_days():
    c = closed(algebra.intersect(), (Y.ts >= 730), (Y.ts < 760), (X.ts >= 760), (X.ts < 790), now=2550)
    p = participation(c, {"x": "ts", "y": "ts"}, Reduction(frozenset(), "ts"))
    b = equal_width(255, 2550)
    assert list(p.join_pids(b)) == [76, 77, 78] and list(p.replication_pids("y", b)) == [73, 74, 75] and not p.replication_pids("x", b)
    assert cost.needed_boundaries(p, b) == 3


@pytest.mark.parametrize("name", list(algebra.BASIC))
def test_classes_of_the_thirteen_relations(name):
    c = closed(algebra.BASIC[name])
    expected = QueryClass.UNRELATED if name in ("before", "after") else QueryClass.CLIQUE
    assert classify(c) is expected and c.sat


def test_clique_is_connected_and_chain_is_no_clique():
    clique = closed(algebra.clique(["x", "y", "z"]), names="xyz")
    chain = closed(algebra.intersect("x", "y"), algebra.intersect("y", "z"), names="xyz")
    assert classify(clique) is QueryClass.CLIQUE and classify(chain) is QueryClass.CHAIN
    assert join_graph(chain) < join_graph(clique)


def test_asymmetry():
    c = closed(algebra.contain())
    assert asymmetric(c, "ts") == {"y"} and asymmetric(c, "te") == {"y"}
    o = closed(algebra.overlap())
    assert asymmetric(o, "ts") == {"y"} and asymmetric(o, "te") == {"x"}
    assert asymmetric(closed(algebra.intersect()), "ts") == set()
    assert asymmetric(closed((X.ts == Y.ts)), "ts") == {"x", "y"}


def test_redundancy_by_layout():
    contain, overlap, meet = closed(algebra.contain()), closed(algebra.overlap()), closed(algebra.BASIC["meets"])
    for x in ("ts", "te"):
        for y in ("ts", "te"):
            assert redundant(contain, {"x": x, "y": y}).dropped == {"y"}
    assert redundant(overlap, {"x": "ts", "y": "ts"}) == Reduction(frozenset("y"), "ts")
    assert redundant(overlap, {"x": "te", "y": "te"}) == Reduction(frozenset("x"), "te")
    assert len(redundant(overlap, {"x": "te", "y": "ts"}).dropped) == 1
    assert redundant(overlap, {"x": "te", "y": "ts"}, {"x": 9.0, "y": 1.0}).dropped == {"x"}
    assert redundant(meet, {"x": "te", "y": "ts"}).dropped == {"x", "y"}
    assert redundant(closed(algebra.intersect()), {"x": "ts", "y": "ts"}).dropped == set()
    assert redundant(contain, {"x": "ts", "y": "other"}).dropped == set()


@pytest.mark.parametrize("name", list(algebra.BASIC))
def test_inequalities_alone_drop_one_operand_at_most(name):
    if any(a in algebra.BASIC[name] and Diff(a.v, a.u, -a.c) in algebra.BASIC[name] for a in algebra.BASIC[name]):
        return  # it has an equality
    c = closed(algebra.BASIC[name])
    for x in ("ts", "te"):
        for y in ("ts", "te"):
            assert len(redundant(c, {"x": x, "y": y}).dropped) <= 1


def test_unsatisfiable():
    assert not closed((X.te < Y.ts), (Y.te < X.ts)).sat
    assert not closed((X.ts > NOW)).sat


def test_implication_and_rendering():
    c = closed((X.ts + 5 <= Y.ts))
    assert c.implies(*(X.ts < Y.te)) and not c.implies(*(Y.ts < X.te))
    assert Conj.of((X.ts < Y.te), Equal("x", "a", "y", "b")).to_sql() == "(x.ts <= y.te - 1) AND (x.a = y.b)"


def test_bounds():
    b = equal_width(15, 2550)
    assert b.n == 15 and b.pid(0) == 0 and b.pid(169) == 0 and b.pid(170) == 1 and b.pid(2550) == 14
    assert list(explicit([0, 10, 20], 30).pids((9, 11))) == [0, 1] and not explicit([0, 10], 30).pids(None)
    assert b.assign(4)[:6] == [0, 1, 2, 3, 0, 1]
    with pytest.raises(ValueError):
        b.assign(16)
    with pytest.raises(ValueError):
        Bounds((1, 2), 5)
    assert homogeneous({"x": b, "y": equal_width(15, 2550)}) and not homogeneous({"x": b, "y": equal_width(5, 2550)})


def test_cost_model():
    s = cost.Stats(14_968, 231.0, 2550)
    assert cost.expected_total(s) == pytest.approx(14_968)
    assert cost.predicted_copies(s, 1, 15) == pytest.approx(15 * cost.expected_active(s))
    assert cost.predicted_overhead(s, 0.5, 15) == pytest.approx(0.5 * 15 * 231 / 2550)
    longer, more = cost.Stats(14_968, 300.0, 2550), cost.predicted_overhead(s, 0.5, 16)
    assert cost.predicted_overhead(longer, 0.5, 15) > cost.predicted_overhead(s, 0.5, 15) < more
    assert cost.predicted_overhead(s, 0.6, 15) > cost.predicted_overhead(s, 0.5, 15)
