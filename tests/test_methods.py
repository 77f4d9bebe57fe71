"""All methods on the literal graphs: answers, retrieved tuples, splits, sizes, conditions, and random graphs."""

import random

import pytest

from linrec import workloads as W
from linrec.plans import classify, methods
from linrec.plans.iterate import Engine
from linrec.plans.planner import explain, solve_auto
from linrec.plans.prepare import prepare
from linrec.plans.query import LinearQuery, UnsafeRecursion, UnsupportedQuery
from linrec.plans.rules import parse_rules
from linrec.plans.split import STRATEGIES, check_split, complete_for_integrated, split_recurring
from linrec.plans.sqlpath import solve_counting_sql, solve_views

ANSWERS = {"regular": "b5 b6 b7 b8 b9", "acyclic": "b1 b5 b6 b7 b8 b9", "cyclic": "b1 b5 b6 b7 b8 b9", "mixed": "q0 q1 q3 q4"}
NAMES = ["magic", "counting"] + [f"{s}_{c}" for s in ("basic", "single", "multiple", "levels", "peel") for c in ("independent", "integrated")]
#: Tuples retrieved on the literal graphs, in the order of NAMES; None where counting is unsafe.
RETRIEVED = {
    "regular": (21, 18, 18, 18, 18, 18, 18, 18, 18, 18, 30, 30),
    "acyclic": (25, 23, 25, 33, 25, 23, 25, 22, 23, 23, 37, 37),
    "cyclic": (32, None, 32, 41, 32, 32, 35, 35, 39, 39, 40, 40),
    "mixed": (49, None, 49, 59, 49, 44, 51, 45, 70, 68, 66, 64),
}
#: Chosen so that every method meets every kind of graph somewhere without running all pairs.
RUNS = [("mixed", n) for n in NAMES if n != "counting"]
RUNS += [("regular", n) for n in ("magic", "counting", "peel_integrated")]
RUNS += [("acyclic", n) for n in ("counting", "basic_integrated", "multiple_integrated", "levels_independent")]
RUNS += [("cyclic", n) for n in ("single_independent", "multiple_independent", "peel_independent")]


def solved(q, name, **options):
    if name == "magic":
        return methods.solve_magic(q, factor=False, **options)
    if name == "counting":
        return methods.solve_counting(q, **options)
    strategy, coupling = name.split("_")
    impl = strategy if strategy in ("levels", "peel") else "peel"
    return methods.solve_hybrid(q, "recurring" if strategy in ("levels", "peel") else strategy, coupling, recurring_impl=impl, factor=False, **options)


def values(df):
    return sorted(r[0] for r in df.collect())


@pytest.mark.parametrize("graph,name", RUNS)
def test_answer_and_cost(spark, graph, name):
    r = solved(W.small_graph(spark, graph), name, measure=True)
    assert values(r.answer) == ANSWERS[graph].split()
    assert r.cost.total == RETRIEVED[graph][NAMES.index(name)]


def test_counting_on_a_cycle(spark):
    q = W.small_graph(spark, "cyclic")
    with pytest.raises(UnsafeRecursion):
        methods.solve_counting(q)


def test_unbound_naive_and_auto(spark):
    q = W.small_graph(spark, "mixed")
    assert values(methods.solve_unbound(q).answer) == ANSWERS["mixed"].split()
    assert values(solve_auto(q).answer) == ANSWERS["mixed"].split()
    assert values(methods.solve_unbound(W.small_graph(spark, "regular"), seminaive=False).answer) == ANSWERS["regular"].split()


SPLITS = {
    "basic": ({}, "abcdefghijkl"),
    "single": ({"a": [0], "b": [1], "c": [1], "d": [1]}, "efghijkl"),
    "multiple": ({"a": [0], "b": [1], "c": [1], "d": [1], "e": [2], "f": [2]}, "ghijkl"),
    "recurring": ({"a": [0], "b": [1], "c": [1], "d": [1], "e": [2], "f": [2], "h": [2, 3], "k": [3, 4]}, "gijl"),
}


@pytest.mark.parametrize("strategy", list(SPLITS))
def test_splits_of_the_mixed_graph(spark, strategy):
    engine = Engine(spark)
    q = prepare(W.small_graph(spark, "mixed"), engine)
    split = STRATEGIES[strategy](engine, q)
    levels = {}
    for r in split.level_part.collect():
        levels.setdefault(r["node"], []).append(r["level"])
    assert {k: sorted(v) for k, v in levels.items()} == SPLITS[strategy][0]
    assert "".join(values(split.pair_part)) == SPLITS[strategy][1]
    if strategy == "single":
        assert split.cut_level == 2
    truth = spark.createDataFrame([(lv, n) for n, ls in SPLITS["recurring"][0].items() for lv in ls], "level long, node string")
    assert check_split(q, split, truth, "independent") == []
    assert check_split(q, complete_for_integrated(engine, q, split), truth, "integrated") == []


def test_sizes_and_classes(spark):
    engine = Engine(spark)
    q = prepare(W.small_graph(spark, "mixed"), engine)
    assert classify.split_sizes(engine, q, "cut") == {"n": 4, "m": 3, "n_safe": 1, "m_safe": 1}
    assert classify.split_sizes(engine, q, "single") == {"n": 6, "m": 6, "n_safe": 2, "m_safe": 3}
    assert classify.split_sizes(engine, q, "nonrecurring") == {"n": 8, "m": 9, "n_safe": 6, "m_safe": 8}
    assert classify.classify_graph(engine, q) == "cyclic"
    assert not classify.is_regular(engine, q)


def test_a_broken_split_loses_the_gadget(spark):
    """An exit hung at a node that the split forgets: exactly its answer is lost."""
    q = W.with_gadget(W.small_graph(spark, "mixed"), "e", 2)
    engine = Engine(spark)
    q = prepare(q, engine)
    split = STRATEGIES["multiple"](engine, q)
    split.level_part = split.level_part.where("node <> 'e'")
    truth = spark.createDataFrame([(2, "e")], "level long, node string")
    assert check_split(q, split, truth, "independent")
    broken = values(methods.solve_split(q, split, "independent", engine=engine).answer)
    assert values(methods.solve_magic(q).answer) == sorted([*broken, "z0"])


def test_random_graphs(spark):
    rng = random.Random(5)
    for _ in range(2):
        n = rng.randint(4, 6)
        pick = lambda a, b, k: list({(f"{a}{rng.randrange(n)}", f"{b}{rng.randrange(n)}") for _ in range(k)})
        q = W.from_lists(spark, pick("v", "v", 2 * n) + [("v0", "v1")], pick("v", "w", n), pick("w", "w", 2 * n), "v0")
        want = values(methods.solve_unbound(q).answer)
        for name in ("magic", "single_integrated", "multiple_independent", "levels_integrated", "peel_integrated"):
            assert values(solved(q, name).answer) == want, name
        engine = Engine(spark)
        p = prepare(q, engine)
        a, b = split_recurring(engine, p, "levels"), split_recurring(engine, p, "peel")
        assert sorted(map(tuple, a.level_part.collect())) == sorted(map(tuple, b.level_part.collect()))
        assert values(a.pair_part) == values(b.pair_part)


def test_edges(spark):
    q = W.from_lists(spark, [("v", "w"), (None, "w")], [("a", "k"), ("a", None)], [("p", "q")], "a")
    assert values(methods.solve_magic(q).answer) == ["k"]  # the source has no left arc
    loop = W.from_lists(spark, [("a", "a")], [("a", "3")], [("2", "3"), ("1", "2"), ("0", "1")], "a")
    assert values(methods.solve_recurring_integrated(loop).answer) == ["0", "1", "2", "3"]
    assert values(methods.solve_counting(loop, on_cycle="bounded").answer) == ["0", "1", "2", "3"]


def test_rules_and_sql(spark):
    q = W.small_graph(spark, "acyclic")
    tables = {"l": q.left, "e": q.exit, "r": q.right}
    text = "p(X, Y) :- e(X, Y). p(X, Y) :- l(X, X1), p(X1, Y1), r(Y, Y1). ?- p(a, Y)."
    assert values(methods.solve_magic(parse_rules(text, tables)).answer) == ANSWERS["acyclic"].split()
    assert values(solve_counting_sql(q)) == ANSWERS["acyclic"].split()
    for bad in (
        "p(X, Y) :- e(X, Y). p(X, Y) :- l(X, X1), p(X1, Y1), r(Y, Y1). ?- p(A, Y).",
        "p(X, Y) :- e(X, Y). p(X, Y) :- p(X, Z), p(Z, Y). ?- p(a, Y).",
        "p(X, Y) :- e(X, Y). ?- p(a, Y).",
        "p(X, Y) :- s(X, Y). s(X, Y) :- e(X, Y). p(X, Y) :- l(X, X1), p(X1, Y1), r(Y, Y1). ?- p(a, Y).",
    ):
        with pytest.raises(UnsupportedQuery):
            parse_rules(bad, tables)
    for name, df in tables.items():
        df.createOrReplaceTempView(f"view_{name}")
    assert values(solve_views(spark, "view_l", "view_e", "view_r", "a", "magic")) == ANSWERS["acyclic"].split()


def test_validation(spark):
    q = W.small_graph(spark, "regular")
    with pytest.raises(UnsupportedQuery):
        LinearQuery(q.left, q.right, q.right, "a").validate()
    with pytest.raises(UnsupportedQuery):
        q.with_(source=None).validate()


def test_many_sources_and_explain(spark):
    q = W.small_graph(spark, "regular")
    got = methods.solve_many(q, spark.createDataFrame([("a",), ("a3",)], "src string"))
    assert sorted(r["y"] for r in got.where("src = 'a'").collect()) == ANSWERS["regular"].split()
    assert sorted(r["y"] for r in got.where("src = 'a3'").collect()) == values(methods.solve_magic(q.with_(source="a3")).answer)
    assert explain(q).startswith("graph class: regular")
