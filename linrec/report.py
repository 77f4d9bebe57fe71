"""Measures all methods on a workload: ``python -m linrec.report <sf_dir> <workload>...`` prints seconds, rounds and tuples retrieved.

Seconds are those of the method as it is used; tuples are counted in a run of its own
in the unit of the cost model, without the deduplication between the pair step's joins.
"""

from __future__ import annotations

import sys
import time
from collections.abc import Callable

from pyspark.sql import SparkSession

from linrec.plans import classify, methods
from linrec.plans.cost import bound
from linrec.plans.iterate import Engine
from linrec.plans.planner import solve_auto
from linrec.plans.prepare import prepare
from linrec.plans.query import LinearQuery, Result, UnsafeRecursion
from linrec.plans.split import STRATEGIES
from linrec.workloads import TABLE_WORKLOADS


def all_methods() -> dict[str, Callable[..., Result]]:
    out: dict[str, Callable[..., Result]] = {"counting": methods.solve_counting, "magic": methods.solve_magic}
    for s in STRATEGIES:
        for c in ("independent", "integrated"):
            out[f"{s}_{c}"] = lambda q, s=s, c=c, **o: methods.solve_hybrid(q, s, c, **o)
    return out


def report(q: LinearQuery) -> list[tuple[str, float, int, int, float]]:
    """(method, seconds, rounds, tuples retrieved, bound) of every method that is safe on the query."""
    engine = Engine(q.left.sparkSession)
    p = prepare(q, engine)
    kind, sizes = classify.classify_graph(engine, p), classify.all_sizes(engine, p)
    rows = []
    for name, method in all_methods().items():
        began = time.time()
        try:
            r = method(q)
        except UnsafeRecursion:
            continue
        r.answer.count()
        took = time.time() - began
        options = {} if name == "counting" else {"factor": False}
        cost = method(q, measure=True, **options).cost.total
        rows.append((name, took, r.rounds, cost, bound("basic" if name.startswith("basic") else name, kind, sizes)))
    began = time.time()
    r = solve_auto(q)
    r.answer.count()
    rows.append((r.method, time.time() - began, r.rounds, solve_auto(q, measure=True).cost.total, float("nan")))
    return rows


def main(args: list[str]) -> None:
    spark = SparkSession.builder.config("spark.ui.showConsoleProgress", "false").getOrCreate()
    spark.sparkContext.setLogLevel("ERROR")
    print("workload | method | seconds | rounds | tuples retrieved | bound")
    for w in args[1:] or ["kin_climb", "region_fanout", "type_cycle"]:
        for name, took, rounds, cost, limit in report(TABLE_WORKLOADS[w](spark, args[0])):
            print(f"{w} | {name} | {took:.1f} | {rounds} | {cost:,} | {limit:,.0f}", flush=True)


if __name__ == "__main__":
    main(sys.argv[1:])
