"""Loops in one task: few jobs however deep the graph, the same rows and counts as the other loops."""

import pytest

from linrec import registry, workloads
from linrec.plans import frontier, iterate, local, methods, sqlpath
from linrec.plans.query import LinearQuery
from linrec.plans.sqlpath import solve_counting_sql
from linrec.workloads import family, small_graph


def brute(left, right, source):
    """Answers of the identity exit by pairs."""
    into, down = {}, {}
    for x, x1 in left:
        into.setdefault(x1, []).append(x)
    for y, y1 in right:
        down.setdefault(y1, []).append(y)
    reach, todo = {source}, [source]
    while todo:
        n = todo.pop()
        todo += [b for a, b in left if a == n and b not in reach and not reach.add(b)]
    pairs = {(n, n) for n in reach}
    todo = list(pairs)
    while todo:
        x, y = todo.pop()
        todo += [p for a in into.get(x, []) if a in reach for b in down.get(y, []) if (p := (a, b)) not in pairs and not pairs.add(p)]
    return sorted(y for x, y in pairs if x == source)


@pytest.fixture
def cuts(monkeypatch):
    seen, old = [], iterate.Engine.cut_observing
    monkeypatch.setattr(iterate.Engine, "cut_observing", lambda self, df, measures: seen.append(1) or old(self, df, measures))
    return seen


@pytest.mark.parametrize("method", ["basic", "recurring", "auto"])
def test_deep_graph_takes_few_jobs(spark, cuts, method):
    k = 150
    q = family(spark, "comb", k)
    r = methods.solve(q) if method == "auto" else methods.solve(q, method, "integrated")
    got = sorted(x["y"] for x in r.answer.collect())
    left = [(i, i + 1) for i in range(k)] + [(i, i + 2) for i in range(k - 1)]
    assert got == brute(left, [(b, a) for a, b in left], 0)
    assert len(cuts) < 20


def test_levels_of_a_cycle_take_few_jobs(spark, cuts):
    """A handle of 60 nodes and a cycle of 60: levels up to twice the number of nodes."""
    k = 60
    r = methods.solve_hybrid(family(spark, "ring", k), "recurring", "integrated", recurring_impl="levels")
    left = [(i, i + 1) for i in range(2 * k - 1)] + [(2 * k - 1, k)]
    assert sorted(x["y"] for x in r.answer.collect()) == brute(left, [(b, a) for a, b in left], 0)
    assert len(cuts) < 20


@pytest.mark.parametrize("factor", [True, False])
def test_same_counts_as_other_loops(spark, monkeypatch, factor, name="mixed"):
    def run():
        found = [methods.solve_magic(small_graph(spark, name), measure=True, factor=factor)]
        found += [methods.solve_hybrid(small_graph(spark, name), s, c, measure=True, factor=factor) for s, c in (("recurring", "integrated"),)]
        return [(sorted(x["y"] for x in r.answer.collect()), {k: v for k, v in r.cost.entries.items() if v}) for r in found]

    here = run()
    monkeypatch.setattr(iterate, "TASK_ARCS", -1)
    assert here == run()


def test_pairs_value_by_value(spark, monkeypatch):
    """Without a cycle among left arcs all right values of a left value come at once, with cycles among right arcs, seeds of several values and packed rows."""
    left = [(i, i + 1) for i in range(150)] + [(i, i + 7) for i in range(0, 140, 3)] + [(500, 501)]
    right = [(b, a) for a, b in left] + [(3, 140), (140, 3), (60, 61)]
    cross = [(i, j) for i in range(0, 150, 4) for j in (i, (i * 5) % 150)]
    q = LinearQuery(spark.createDataFrame(left, "x long, x1 long"), spark.createDataFrame(cross, "x long, y long"), spark.createDataFrame(right, "y long, y1 long"), 0)

    def run(strategy, coupling):
        r = methods.solve(q, strategy) if coupling is None else methods.solve(q, strategy, coupling)
        return sorted(x["y"] for x in r.answer.collect()), r

    monkeypatch.setattr(local, "ROWS", 0)
    want = {m: run(*m) for m in (("magic", None), ("basic", "independent"), ("basic", "integrated"))}
    assert len({tuple(rows) for rows, _ in want.values()}) == 1
    monkeypatch.setattr(local, "ROWS", 50_000)
    for m, (rows, by_rounds) in want.items():
        got, r = run(*m)
        assert got == rows
        assert r.rounds < by_rounds.rounds


@pytest.mark.parametrize("hashed", [10**6, 0])
def test_focus_takes_few_jobs(spark, cuts, monkeypatch, hashed):
    """Left arcs too many for a task are cut in one job to those that leave reachable nodes, a long chain; by rounds beyond ``HASHED``."""
    monkeypatch.setattr(iterate, "TASK_ARCS", 150)
    monkeypatch.setattr(frontier, "HASHED", hashed)
    k = 60
    chain = [(f"n{i}", f"n{i + 1}") for i in range(k)] + [(f"n{k}", f"n{k - 1}")]
    far = [(f"m{i}", f"m{i + 1}") for i in range(100)]
    left = spark.createDataFrame(chain + far, "x string, x1 string")
    engine, q = methods._engine(LinearQuery(left, None, workloads._flip(left), "n0"), False, None)
    assert sorted(map(tuple, q.left.collect())) == sorted(chain)
    assert engine.arcs == {"left": k + 1, "right": len(chain + far)}
    assert sorted(map(tuple, q.right.collect())) == sorted((b, a) for a, b in chain + far)
    assert len(cuts) < (4 if hashed else 50)


@pytest.mark.parametrize("limits", [{"BYTES": 0}, {"CHUNK": 2}, {"CELLS": 0}, {"SEEDS": 0}])
def test_limits_change_nothing(spark, monkeypatch, limits):
    want = brute(*(lambda left: (left, [(b, a) for a, b in left]))([(i, i + 1) for i in range(9)] + [(i, i + 2) for i in range(8)]), 0)
    for k, v in limits.items():
        monkeypatch.setattr(local, k, v)
    for r in (methods.solve_magic(family(spark, "comb", 9)), methods.solve_counting(family(spark, "comb", 9))):
        assert sorted(x["y"] for x in r.answer.collect()) == want


def test_focus_on_what_is_reachable(spark, monkeypatch):
    """Left arcs too many for a task, those that leave reachable nodes not."""
    q = family(spark, "comb", 9)
    far = spark.range(1000, 1100).selectExpr("id AS x", "id + 1 AS x1")
    monkeypatch.setattr(iterate, "TASK_ARCS", 50)
    wide = LinearQuery(q.left.union(far), None, q.right, 0)
    engine, focused = methods._engine(wide, False, None)
    assert focused.left.count() == q.left.count() == engine.arcs["left"]
    assert sorted(x["y"] for x in methods.solve_magic(wide).answer.collect()) == list(range(5))  # half of the way up, all of it by single steps down


def test_counts_of_many_sources_are_made_without_their_pairs(spark):
    """Twins, an exit of a value's own, sources without arcs or exits; as many as ``solve_many`` has rows."""
    left = [(f"c{i}", f"n{i % 3}") for i in range(12)] + [("n0", "r"), ("n1", "r"), ("n2", "s"), ("s", "n0")]
    sources = spark.createDataFrame([(v,) for v in ("c0", "c1", "c2", "n0", "s", "r", "nowhere")], "src string")
    for exit_ in (None, [("c0", "n1"), ("r", "r"), ("n1", "c1"), ("c1", "c4"), ("nowhere", "q")]):
        cross = None if exit_ is None else spark.createDataFrame(exit_, "x string, y string")
        q = LinearQuery(spark.createDataFrame(left, "x string, x1 string"), cross, spark.createDataFrame(left, "y string, y1 string"), "c0")
        want = {r["src"]: r["n"] for r in methods.solve_many(q, sources).groupBy("src").agg({"*": "count"}).toDF("src", "n").collect()}
        assert {r["src"]: r["n"] for r in methods.count_many(q, sources).collect()} == want


def test_recursion_in_sql_is_as_deep_as_the_graph(spark):
    k = 130
    assert sorted(r["y"] for r in solve_counting_sql(family(spark, "comb", k)).collect()) == list(range(k // 2 + 1))


def test_classes_of_the_examples_read_a_table(spark, sf_dir):
    classes = {"regular": {"single"}, "acyclic": {"single", "multiple"}, "cyclic": {"single", "recurring"}, "mixed": {"single", "multiple", "recurring"}}
    for name, want in classes.items():
        assert registry._load(spark, sf_dir, f"dates_{name}").left.inputFiles()
        got = registry.queries()[f"literal_{name}__classes"](spark, sf_dir)
        assert {r["node_class"] for r in got.select("node_class").distinct().collect()} == want
        assert got.where("node = 'all'").count() == 1 and "a1" not in {r["node"] for r in got.collect()}


def test_recursion_in_sql_holds_few_rows(spark, monkeypatch):
    """A row a block of levels, so that neither rows nor jobs grow with values; small blocks, exits to keys of another type, and more arcs than a task takes change nothing."""
    k = 70
    left = [(i, i + 1) for i in range(k)] + [(i, i + 2) for i in range(k - 1)]
    cross = [(i, f"{i}") for i in range(0, k, 3)] + [(5, "nowhere")]
    right = [(f"{a}", f"{b}") for a, b in left]
    crossed = LinearQuery(family(spark, "comb", k).left, spark.createDataFrame(cross, "x long, y string"), spark.createDataFrame(right, "y string, y1 string"), 0)
    want = sorted(r["y"] for r in methods.solve_counting(crossed).answer.collect())
    monkeypatch.setattr(sqlpath, "STRIDE_ROWS", 100)  # as where arcs are too many for longer strides
    spark.conf.set("spark.sql.cteRecursionRowLimit", 100)
    try:
        assert sorted(r["y"] for r in solve_counting_sql(family(spark, "comb", k)).collect()) == brute(left, [(b, a) for a, b in left], 0)
        assert sorted(r["y"] for r in solve_counting_sql(crossed).collect()) == want
        monkeypatch.setattr(sqlpath, "BLOCK", 16)
        monkeypatch.setattr(sqlpath, "BLOCK_ROWS", 40)
        monkeypatch.setattr(sqlpath, "PART", 3)
        assert sorted(r["y"] for r in solve_counting_sql(crossed).collect()) == want
        with pytest.raises(Exception, match="cyclic or deeper"):
            solve_counting_sql(family(spark, "ring", 5)).collect()
    finally:
        spark.conf.unset("spark.sql.cteRecursionRowLimit")
    monkeypatch.setattr(iterate, "TASK_ARCS", 0)
    assert sorted(r["y"] for r in solve_counting_sql(crossed).collect()) == want


def test_left_arcs_are_cut_before_they_are_deduplicated(spark, monkeypatch):
    """Repeated arcs and null ends, in small sorted runs that become one on a long way."""
    k = 40
    chain = [(f"n{i}", f"n{i + 1}") for i in range(k)] + [(f"n{k}", "n7"), ("n3", "n9")]
    far = [(f"m{i}", f"m{i % 30}") for i in range(100)]
    right = [(f"n{(3 * i) % k}", f"n{i}") for i in range(k)]
    monkeypatch.setattr(iterate, "TASK_ARCS", 60)
    monkeypatch.setattr(local, "RUN", 7, raising=False)
    monkeypatch.setattr(local, "MERGED", 5, raising=False)
    given, old = [], local.reached
    monkeypatch.setattr(local, "reached", lambda engine, source, left: given.append(left.count()) or old(engine, source, left))
    left = spark.createDataFrame([*chain, *far, *chain, *far, ("n0", None)], "x string, x1 string").repartition(3)
    q = LinearQuery(left, None, spark.createDataFrame(right, "y string, y1 string"), "n0")
    engine, focused = methods._engine(q, False, None)
    assert given == [2 * len(chain + far)]
    assert sorted(map(tuple, focused.left.collect())) == sorted(chain)
    assert engine.arcs == {"left": len(chain), "right": k} and focused.dropped == {"left": 1, "right": 0}
    for r in (methods.solve(q), methods.solve(q, "basic", "independent"), methods.solve_hybrid(q, "recurring", recurring_impl="levels")):
        assert sorted(x["y"] for x in r.answer.collect()) == brute(chain, right, "n0")
