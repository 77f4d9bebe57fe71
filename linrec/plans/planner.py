"""Choosing a method from what step 1 finds, and explaining the choice."""

from __future__ import annotations

from pyspark.sql import functions as F

from linrec.plans.classify import all_sizes, classify_graph, classify_nodes
from linrec.plans.cost import METHODS, bound, bound_peeled
from linrec.plans.frontier import marked_reach, prepare_from_source
from linrec.plans.iterate import Engine
from linrec.plans.methods import solve_counting, solve_hybrid, solve_split
from linrec.plans.prepare import prepare
from linrec.plans.query import LinearQuery, Result, Split
from linrec.plans.split import _leveled, _pieces, complete_for_integrated, split_recurring


def solve_auto(q: LinearQuery, measure: bool = False) -> Result:
    """Counting on regular data; else integrated: recurring if it can give counting more nodes than multiple does, else multiple.

    The decision comes with step 1: a loop that uses each arc twice at most tells
    single nodes from others.  Only if some are not single is the graph peeled; nodes
    with several but finitely many distances move to counting if carrying all of them
    (at most nodes times arcs) costs no more than the pair steps that they save.
    """
    engine = Engine(q.left.sparkSession, measure)
    q = prepare_from_source(engine, q)
    m = marked_reach(engine, q, expand_second=True)
    if not m.n_again:
        split = _pieces(engine, _leveled(m.reach), m.reach.select("node").limit(0), reach=m.reach, strategy="auto-regular", regular=True)
        return _named(solve_split(q, split, "integrated", engine=engine), "auto:counting")
    single = _pieces(engine, _leveled(m.reach).join(m.again, "node", "left_anti").select("level", "node"), m.again.distinct(), reach=m.reach, strategy="multiple", regular=False)
    m_left, m_right = engine.arcs["left"], engine.arcs["right"]
    extra = m.n - single.level_rows  # nodes that are multiple or recurring
    if extra * m_left <= (m_left - single.level_rows) * m_right:
        peeled = split_recurring(engine, q)
        if peeled.pair_rows < single.pair_rows:
            return _named(solve_split(q, complete_for_integrated(engine, q, peeled), "integrated", engine=engine), "auto:recurring")
    return _named(solve_split(q, complete_for_integrated(engine, q, single), "integrated", engine=engine), "auto:multiple")


def _named(r: Result, method: str) -> Result:
    r.method = method
    return r


def explain(q: LinearQuery) -> str:
    """Graph class, sizes and the bound of every method, cheapest first."""
    engine = Engine(q.left.sparkSession)
    q = prepare(q, engine)
    kind = classify_graph(engine, q)
    sizes = all_sizes(engine, q)
    rows = sorted((bound(m, kind, sizes), m) for m in METHODS)
    rows += [(bound_peeled(c, kind, sizes), f"recurring_{c} (peeled)") for c in ("independent", "integrated")]
    deepest = classify_nodes(engine, q).agg(F.max("first_level")).first()[0]
    lines = [f"graph class: {kind}", f"rounds of the reach loop: {deepest + 1}", "sizes: " + ", ".join(f"{k}={v}" for k, v in sizes.items())]
    return "\n".join(lines + [f"{b:>14,.0f}  {m}" for b, m in sorted(rows)])
