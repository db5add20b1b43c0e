import pytest

from conceptbridge.plans import rules as rl
from conceptbridge.workloads.models import CLOSURE, PARTIAL_ORDER, WIN_MOVE

X, Y = rl.v("X Y")


def moves(spark, pairs):
    return {"move": spark.createDataFrame(pairs, "x string, y string")}


def brute_win(pairs):
    """The alternating fixpoint on sets."""
    def gamma(j):
        return {x for x, y in pairs if y not in j}

    under, over = set(), gamma(set())
    while True:
        u = gamma(over)
        o = gamma(u)
        if (u, o) == (under, over):
            return under, over - under
        under, over = u, o


def test_win_move(spark):
    for pairs, want in (([("a", "b"), ("b", "a"), ("b", "c"), ("c", "d")], ({"c"}, {"a", "b"})), ([("a", "b"), ("b", "c"), ("c", "d")], ({"a", "c"}, set()))):
        true, undefined = rl.well_founded(WIN_MOVE, moves(spark, pairs))
        got = {r[0] for r in true["win"].collect()}, {r[0] for r in undefined["win"].collect()}
        assert got == want == brute_win(pairs)


def test_stratified_equals_well_founded(spark):
    program = [*CLOSURE, rl.Rule(rl.Atom("far", (X, Y)), (rl.Atom("c", (X,)), rl.Atom("c", (Y,)), rl.Not(rl.Atom("tc", (X, Y)))))]
    env = {"isa": spark.createDataFrame([("a", "b"), ("b", "c")], "x string, y string"), "c": spark.createDataFrame([("a",), ("b",), ("c",)], "x string")}
    plain = rl.evaluate(program, env)
    naive = rl.evaluate(program, env, "naive")
    assert plain["far"].count() == 6 and set(plain["tc"].collect()) == set(naive["tc"].collect())
    assert rl.stratify(program) == [["tc"], ["far"]] and rl.classify(program) == "stratified"


def test_ladder_and_refusals():
    assert rl.classify(PARTIAL_ORDER) == "fo" and rl.classify(CLOSURE) == "positive_recursive" and rl.classify(WIN_MOVE) == "well_founded"
    with pytest.raises(rl.NotStratified):
        rl.stratify(WIN_MOVE)
    with pytest.raises(rl.UnsafeRule):
        rl.check_safe(rl.Rule(rl.Atom("p", (X, Y)), (rl.Atom("q", (X,)),)))
    from conceptbridge.operators.semantics import UndecidableFragment, require_decidable

    with pytest.raises(UndecidableFragment):
        require_decidable([rl.Rule(rl.Atom("p", (rl.Term("f", (X,)),)), (rl.Atom("p", (X,)),))])
    require_decidable(CLOSURE)
