"""The SQL surface: solving over temporary views, and counting as recursive common table expressions."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession

from linrec.plans.iterate import Engine
from linrec.plans.methods import solve
from linrec.plans.prepare import prepare
from linrec.plans.query import LinearQuery


def solve_views(spark: SparkSession, left: str, exit_: str | None, right: str, source, strategy: str = "auto", coupling: str = "integrated", into: str | None = None) -> DataFrame:
    """Solves over views or tables by name; with ``into`` the answer becomes a temporary view."""
    q = LinearQuery(spark.table(left), None if exit_ is None else spark.table(exit_), spark.table(right), source).validate()
    found = solve(q, strategy, coupling).answer if strategy not in ("auto", "counting", "magic", "unbound") else solve(q, strategy).answer
    if into:
        found.createOrReplaceTempView(into)
    return found


#: Most rows of the arcs of a longer stride, and most steps of a stride.
STRIDE_ROWS, STRIDE = 1_000_000, 64
#: Most levels that an iteration walks in one row, values after which it walks no further, and levels that are gathered at once.
BLOCK, BLOCK_ROWS, PART = 1024, 1_000_000, 32


def _strides(engine: Engine, spark: SparkSession, arcs: str, a: str, b: str) -> dict[int, str]:
    """Views ``a, b`` of the ends of 1, 2, 4, ... arcs in a row, doubled while three times as many rows are few."""
    first, n = engine.cut(spark.sql(f"SELECT {a} AS a, {b} AS b FROM {arcs}"))
    first.createOrReplaceTempView(f"{arcs}_1")
    out, k = {1: f"{arcs}_1"}, 1
    while 3 * n <= STRIDE_ROWS and 2 * k <= STRIDE:
        view = out[k]
        longer, n = engine.cut(spark.sql(f"SELECT DISTINCT p.a, q.b FROM {view} p JOIN {view} q ON q.a = p.b"))
        if n > STRIDE_ROWS:
            break
        k *= 2
        out[k] = f"{arcs}_{k}"
        longer.createOrReplaceTempView(out[k])
    return out


def _blocks(engine: Engine, q: LinearQuery, tag: str, max_level: int | None) -> DataFrame:
    """``y`` by recursions over blocks of levels: a row holds what all levels of a block reach, as arrays of numbers.

    Keys are numbered and arcs are one row each of left and right: the heads by the number of the tail.  An
    iteration walks ``BLOCK`` levels, or fewer that have ``BLOCK_ROWS`` values, so a deep graph takes few jobs, the
    driver plans few, and only arrays of a block are held at once.
    """
    spark = q.left.sparkSession
    ends = {"l": ["SELECT x FROM l_{t}", "SELECT x1 FROM l_{t}", "SELECT node FROM s_{t}"], "r": ["SELECT y FROM r_{t}", "SELECT y1 FROM r_{t}"]}
    if q.exit is None:  # one key is one number on both sides
        ends["l"] += ends.pop("r")
    else:
        ends["l"].append("SELECT x FROM e_{t}")
        ends["r"].append("SELECT y FROM e_{t}")
    for side, parts in ends.items():
        numbered, _ = engine.cut(spark.sql(f"SELECT v, CAST(row_number() OVER (ORDER BY v) AS INT) - 1 AS id FROM ({' UNION '.join(parts).format(t=tag)}) AS t(v)"))
        numbered.createOrReplaceTempView(f"id_{side}_{tag}")
    below = "r" if "r" in ends else "l"

    def heads(arcs: str, a: str, b: str, tails: str, to: str) -> str:
        view = f"{arcs}_heads_{tag}"
        row, _ = engine.cut(spark.sql(f"""
            SELECT transform(array_sort(collect_list(struct(id, heads))), n -> n.heads) AS heads FROM (
                SELECT i.id, collect_list(j.id) AS heads FROM id_{tails}_{tag} i
                LEFT JOIN {arcs}_{tag} g ON g.{a} = i.v LEFT JOIN id_{to}_{tag} j ON j.v = g.{b} GROUP BY i.id)"""))
        row.createOrReplaceTempView(view)
        return view

    up_arcs, down_arcs = heads("l", "x", "x1", "l", "l"), heads("r", "y1", "y", below, below)
    if max_level is None:
        max_level = spark.sql(f"SELECT count(*) FROM id_l_{tag}").first()[0]
    step = "array_distinct(flatten(transform({}, v -> g.heads[v])))"
    starts, n = engine.cut(spark.sql(f"""
        WITH RECURSIVE up(level, start, run) MAX RECURSION LEVEL {max_level + 2} AS (
            SELECT 0L, array(i.id), named_struct('n', 0L, 'now', array(i.id), 'room', {BLOCK_ROWS}L) FROM s_{tag} s JOIN id_l_{tag} i ON i.v = s.node
            UNION ALL
            SELECT u.level + u.run.n, u.run.now, aggregate(sequence(1, {BLOCK}), named_struct('n', 0L, 'now', u.run.now, 'room', {BLOCK_ROWS}L),
                (run, k) -> IF(size(run.now) = 0 OR run.room <= 0, run, named_struct('n', run.n + 1, 'now', {step.format('run.now')}, 'room', run.room - size(run.now))))
            FROM up u CROSS JOIN {up_arcs} g
            WHERE size(u.run.now) > 0 AND IF(u.level + u.run.n > {max_level}, raise_error('left arcs are cyclic or deeper than {max_level} levels'), true))
        SELECT level, start, run.n AS n FROM up WHERE run.n > 0"""))
    starts.repartition(n).createOrReplaceTempView(f"starts_{tag}")  # from here on blocks are walked side by side
    # what a lambda has gathered is copied in every step, so levels are gathered by parts
    part = f"""aggregate(sequence(1, {PART}), named_struct('levels', CAST(array() AS ARRAY<ARRAY<INT>>), 'now', element_at(parts, -1).now),
        (part, k) -> IF(size(part.now) = 0, part, named_struct('levels', concat(part.levels, array(part.now)), 'now', {step.format('part.now')})))"""
    up, n = engine.cut(spark.sql(f"""
        SELECT level, slice(flatten(transform(aggregate(sequence(1, ceil(n / {PART})), array(named_struct('levels', CAST(array() AS ARRAY<ARRAY<INT>>), 'now', start)),
            (parts, i) -> concat(parts, array({part}))), p -> p.levels)), 1, CAST(n AS INT)) AS levels
        FROM starts_{tag} CROSS JOIN {up_arcs} g"""))
    up.createOrReplaceTempView(f"up_{tag}")
    if q.exit is not None:
        crossing = heads("e", "x", "y", "l", "r")
        up, _ = engine.cut(spark.sql(f"SELECT level, transform(levels, now -> {step.format('now')}) AS levels FROM up_{tag} CROSS JOIN {crossing} g"))
        up.createOrReplaceTempView(f"up_{tag}")
    return spark.sql(f"""
        WITH RECURSIVE down(level, now) MAX RECURSION LEVEL {n + 2} AS (
            SELECT max(level + size(levels)), CAST(array() AS ARRAY<INT>) FROM up_{tag}
            UNION ALL
            SELECT /*+ BROADCAST(d) */ u.level, aggregate(reverse(u.levels), d.now, (below, seeds) -> array_union({step.format('below')}, seeds))
            FROM down d JOIN up_{tag} u ON u.level + size(u.levels) = d.level CROSS JOIN {down_arcs} g)
        SELECT i.v AS y FROM (SELECT explode(now) AS id FROM down WHERE level = 0) JOIN id_{below}_{tag} i USING (id)""")


def solve_counting_sql(q: LinearQuery, max_level: int | None = None) -> DataFrame:
    """``y``: counting as two recursions, for acyclic left arcs no deeper than ``max_level`` (None: than they have nodes).

    The recursion sees the last level alone, so it can deduplicate within a level but
    not against history: it expresses counting, not the methods that filter by what
    was reached.  A deeper or cyclic graph fails.  Relations of at most ``iterate.TASK_ARCS`` arcs
    are walked in blocks of levels.  With more an
    iteration takes a stride of several arcs, as each costs a job; plain joins by halves of
    a stride fill in the levels between, and on the way down gather them.
    """
    spark = q.left.sparkSession
    engine, tag = Engine(spark), uuid.uuid4().hex[:8]
    q = prepare(q, engine)
    q.source_row().createOrReplaceTempView(f"s_{tag}")
    for name in ("left", "right") if q.exit is None else ("left", "right", "exit"):
        getattr(q, name).createOrReplaceTempView(f"{name[0]}_{tag}")
    if max(engine.arcs.values()) <= engine.task_arcs:
        return _blocks(engine, q, tag, max_level)
    left, right = _strides(engine, spark, f"l_{tag}", "x", "x1"), _strides(engine, spark, f"r_{tag}", "y1", "y")
    if max_level is None:
        max_level = spark.sql(f"SELECT count(DISTINCT v) FROM (SELECT a AS v FROM {left[1]} UNION ALL SELECT b FROM {left[1]})").first()[0] + 1
    cross = f"SELECT level, node AS y FROM up_{tag}"
    if q.exit is not None:
        cross = f"SELECT u.level, e.y FROM up_{tag} u JOIN e_{tag} e ON e.x = u.node"
    stride = max(left)
    up, _ = engine.cut(spark.sql(f"""
        WITH RECURSIVE up(level, node) MAX RECURSION LEVEL {max_level // stride + 2} AS (
            SELECT 0L, node FROM s_{tag}
            UNION ALL
            SELECT DISTINCT u.level + {stride}, l.b FROM up u JOIN {left[stride]} l ON l.a = u.node)
        SELECT level, node FROM up"""))
    for k in sorted(left, reverse=True)[1:]:
        up.createOrReplaceTempView(f"up_{tag}")
        up = spark.sql(f"SELECT level, node FROM up_{tag} UNION SELECT u.level + {k}, l.b FROM up_{tag} u JOIN {left[k]} l ON l.a = u.node")
    up.createOrReplaceTempView(f"up_{tag}")
    seeds, _ = engine.cut(spark.sql(cross).distinct())
    stride = max(right)
    for k in sorted(right)[:-1]:
        seeds.createOrReplaceTempView(f"c_{tag}")
        seeds = spark.sql(f"SELECT level, y FROM c_{tag} WHERE level & {k} = 0 UNION SELECT c.level - {k}, r.b FROM c_{tag} c JOIN {right[k]} r ON r.a = c.y WHERE c.level & {k} <> 0")
    seeds, _ = engine.cut(seeds)  # a recursion cannot stand in another's anchor
    seeds.createOrReplaceTempView(f"c_{tag}")
    return spark.sql(f"""
        WITH RECURSIVE down(level, y) MAX RECURSION LEVEL {max_level // stride + 2} AS (
            SELECT level, y FROM c_{tag}
            UNION ALL
            SELECT DISTINCT d.level - {stride}, r.b FROM down d JOIN {right[stride]} r ON r.a = d.y WHERE d.level > 0)
        SELECT DISTINCT y FROM down WHERE level = 0""")
