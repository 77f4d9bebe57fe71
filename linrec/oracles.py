"""DuckDB SQL of the workloads and of what the methods must return, by definition and not by the methods."""

from __future__ import annotations

from linrec.workloads import literal_parts

_CLIMB = """
    SELECT 'O' || o_orderkey AS x, 'C' || o_custkey AS x1 FROM orders
    UNION SELECT 'C' || c_custkey, 'N' || c_nationkey FROM customer
    UNION SELECT 'N' || n_nationkey, 'R' || n_regionkey FROM nation"""
_NEXT = "SELECT event_id AS x, lead(event_id) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS x1 FROM events"
_NEXT_SAME = "SELECT event_id AS x, lead(event_id) OVER (PARTITION BY user_id, event_type ORDER BY ts, event_id) AS x1 FROM events"
_EVENT_EXIT = """SELECT x, y FROM (
    SELECT a.event_id AS x, b.event_id AS y, row_number() OVER (PARTITION BY a.event_id ORDER BY b.ts, b.event_id) AS k
    FROM events a JOIN events b ON b.user_id = a.user_id + 1 AND b.event_type = a.event_type AND b.ts > a.ts) WHERE k = 1"""
_FLIP = "SELECT x1 AS y, x AS y1 FROM l"
_FIRST_EVENT = "(SELECT event_id FROM events ORDER BY user_id, event_id LIMIT 1)"
_BESIDE = """SELECT a.l_suppkey AS s, b.l_suppkey AS t, a.l_returnflag AS flag FROM lineitem a
    JOIN lineitem b ON a.l_orderkey = b.l_orderkey AND b.l_linenumber = a.l_linenumber + 1 WHERE a.l_quantity >= 46 AND b.l_quantity >= 46"""

#: Left, exit (None: identity), right and source of each workload on tables.
PARTS: dict[str, tuple[str, str | None, str, str]] = {
    "kin_climb": (_CLIMB, None, "SELECT x AS y, x1 AS y1 FROM l", "'O0'"),
    "region_fanout": (
        f"SELECT x1 AS x, x AS x1 FROM ({_CLIMB})",
        "SELECT 'O' || l_orderkey AS x, 'P' || l_partkey AS y FROM lineitem WHERE l_linenumber = 1",
        "SELECT p_brand AS y, 'P' || p_partkey AS y1 FROM part UNION SELECT p_type, p_brand FROM part UNION SELECT 'Z' || CAST(floor(p_size / 10) AS INTEGER), p_type FROM part",
        "'R0'",
    ),
    "event_chain": (f"SELECT * FROM ({_NEXT}) WHERE x1 IS NOT NULL", _EVENT_EXIT, _FLIP, _FIRST_EVENT),
    "event_dag": (
        f"SELECT * FROM ({_NEXT}) WHERE x1 IS NOT NULL UNION SELECT * FROM ({_NEXT_SAME}) WHERE x1 IS NOT NULL",
        _EVENT_EXIT,
        f"SELECT x1 AS y, x AS y1 FROM ({_NEXT}) WHERE x1 IS NOT NULL",
        _FIRST_EVENT,
    ),
    "type_cycle": (
        "SELECT DISTINCT * FROM (SELECT event_type AS x, lead(event_type) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS x1 FROM events) WHERE x1 IS NOT NULL",
        None,
        _FLIP,
        "'signup'",
    ),
    "supply_mix": (
        f"""SELECT * FROM (
    SELECT 'C' || o_custkey AS x, 'O' || arg_min(o_orderkey, (o_orderdate, o_orderkey)) AS x1 FROM orders GROUP BY o_custkey
    UNION SELECT 'O' || o_orderkey, 'O' || lead(o_orderkey) OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey) FROM orders
    UNION SELECT 'O' || o_orderkey, 'O' || n FROM (SELECT o_orderkey, o_orderpriority, lead(o_orderkey) OVER (PARTITION BY o_custkey, o_orderpriority ORDER BY o_orderdate, o_orderkey) AS n FROM orders)
        WHERE o_orderpriority IN ('1-URGENT', '2-HIGH')
    UNION SELECT 'O' || l_orderkey, 'S' || l_suppkey FROM lineitem WHERE l_quantity >= 49
    UNION SELECT 'S' || s, 'S' || t FROM ({_BESIDE})) WHERE x1 IS NOT NULL""",
        "SELECT 'O' || l_orderkey AS x, 'S' || l_suppkey AS y FROM lineitem WHERE l_returnflag = 'R' AND l_linenumber = 2 UNION SELECT 'S' || s_suppkey, 'S' || ((7 * s_suppkey + 3) % (SELECT count(*) FROM supplier)) FROM supplier",
        f"SELECT DISTINCT 'S' || t AS y, 'S' || s AS y1 FROM ({_BESIDE}) WHERE flag = 'R'",
        "'C0'",
    ),
    "accident": (
        f"{_CLIMB} UNION SELECT 'R' || n_regionkey, 'C' || o_custkey FROM orders JOIN customer ON c_custkey = o_custkey JOIN nation ON n_nationkey = c_nationkey WHERE o_orderkey = 0",
        None,
        f"SELECT x AS y, x1 AS y1 FROM ({_CLIMB})",
        "'O0'",
    ),
    "turn_chain": (
        "SELECT DISTINCT {'conv_id': a.conv_id, 'turn': a.turn} AS x, {'conv_id': b.conv_id, 'turn': b.turn} AS x1 FROM conversations a JOIN conversations b ON a.conv_id = b.conv_id AND b.turn = a.turn + 1",
        "SELECT DISTINCT {'conv_id': a.conv_id, 'turn': a.turn} AS x, {'conv_id': b.conv_id, 'turn': b.turn} AS y FROM conversations a JOIN conversations b ON b.conv_id = a.conv_id + 1 AND b.turn = a.turn",
        _FLIP,
        "{'conv_id': CAST(0 AS BIGINT), 'turn': CAST(0 AS BIGINT)}",
    ),
    "page_dag": (
        """SELECT DISTINCT * FROM (SELECT page_id AS x, lead(page_id) OVER (PARTITION BY href ORDER BY page_id) AS x1
    FROM (SELECT page_id, unnest(list_distinct(regexp_extract_all(html, 'href="([^"]*)"', 1))) AS href FROM pages)) WHERE x1 IS NOT NULL""",
        None,
        _FLIP,
        "CAST(0 AS BIGINT)",
    ),
}


_DATES = """SELECT 'all' AS x, substr(CAST(o_orderdate AS VARCHAR), 1, 4) AS x1 FROM orders
    UNION SELECT substr(CAST(o_orderdate AS VARCHAR), 1, 4), substr(CAST(o_orderdate AS VARCHAR), 1, 7) FROM orders"""
_DAYS = " UNION SELECT substr(CAST(o_orderdate AS VARCHAR), 1, 7), substr(CAST(o_orderdate AS VARCHAR), 1, 10) FROM orders"
_SHORT = " UNION SELECT substr(CAST(o_orderdate AS VARCHAR), 1, 4), substr(CAST(o_orderdate AS VARCHAR), 1, 10) FROM orders WHERE o_orderpriority = '1-URGENT'"
_BACK = " UNION SELECT substr(CAST(o_orderdate AS VARCHAR), 1, 7), substr(CAST(o_orderdate AS VARCHAR), 1, 4) FROM orders WHERE o_orderpriority = '1-URGENT'"
_STATES = " UNION SELECT 'all', o_orderstatus FROM orders UNION SELECT o_orderstatus, o_orderpriority FROM orders UNION SELECT o_orderpriority, o_orderstatus FROM orders"
for _name, _more in {"regular": _DAYS, "acyclic": _DAYS + _SHORT, "cyclic": _BACK, "mixed": _DAYS + _SHORT + _STATES}.items():
    PARTS[f"dates_{_name}"] = (_DATES + _more, None, _FLIP, "'all'")


def _values(rows: list[tuple[str, str]]) -> str:
    return "SELECT * FROM (VALUES " + ", ".join(f"('{a}', '{b}')" for a, b in rows) + ")"


for _name in ("regular", "acyclic", "cyclic", "mixed"):
    _l, _e, _r = literal_parts(_name)
    PARTS[f"literal_{_name}"] = (f"SELECT col0 AS x, col1 AS x1 FROM ({_values(_l)})", f"SELECT col0 AS x, col1 AS y FROM ({_values(_e)})", f"SELECT col0 AS y, col1 AS y1 FROM ({_values(_r)})", "'a'")


def base(workload: str) -> str:
    """The relations ``l, e, r``, what is reachable, and the pairs, as common table expressions."""
    left, exit_, right, source = PARTS[workload]
    cross = exit_ or "SELECT node AS x, node AS y FROM reach"
    return f"""WITH RECURSIVE l AS ({left}),
r AS ({right}),
reach(node) AS (SELECT {source} UNION SELECT l.x1 FROM reach JOIN l ON l.x = reach.node),
e AS ({cross}),
pairs(x, y) AS (
    SELECT e.x, e.y FROM e JOIN reach ON e.x = reach.node
    UNION SELECT l.x, r.y FROM pairs p JOIN l ON l.x1 = p.x JOIN reach ON l.x = reach.node JOIN r ON r.y1 = p.y),
k AS (SELECT count(*) AS n FROM reach),
levels(level, node) AS (
    SELECT CAST(0 AS BIGINT), {source} UNION SELECT level + 1, l.x1 FROM levels JOIN l ON l.x = levels.node WHERE level < 2 * (SELECT n FROM k) - 1),
classes AS (
    SELECT node, CASE WHEN max(level) >= (SELECT n FROM k) THEN 'recurring' WHEN count(*) > 1 THEN 'multiple' ELSE 'single' END AS node_class, min(level) AS first_level
    FROM levels GROUP BY node)
"""


def answer(workload: str) -> str:
    source = PARTS[workload][3]
    if workload == "turn_chain":
        return base(workload) + f"SELECT DISTINCT y.conv_id AS y_conv, y.turn AS y_turn FROM pairs WHERE x = {source}"
    return base(workload) + f"SELECT DISTINCT y FROM pairs WHERE x = {source}"


def pairs(workload: str) -> str:
    return base(workload) + "SELECT x, y FROM pairs"


def reach(workload: str) -> str:
    return base(workload) + "SELECT node, first_level FROM classes"


def levels(workload: str) -> str:
    return base(workload) + "SELECT level, node FROM levels"


def classes(workload: str) -> str:
    return base(workload) + "SELECT node, node_class, first_level FROM classes"


def graph_class(workload: str) -> str:
    return base(workload) + "SELECT CASE WHEN bool_or(node_class = 'recurring') THEN 'cyclic' WHEN bool_or(node_class = 'multiple') THEN 'acyclic' ELSE 'regular' END AS graph_class FROM classes"


_INSIDE = {
    "basic": "NOT EXISTS (SELECT 1 FROM classes WHERE node_class <> 'single')",
    "single": "c.first_level < coalesce((SELECT min(first_level) FROM classes WHERE node_class <> 'single'), c.first_level + 1)",
    "multiple": "c.node_class = 'single'",
    "recurring": "c.node_class <> 'recurring'",
}


def split_level(strategy: str, workload: str) -> str:
    return base(workload) + f"SELECT level, v.node FROM levels v JOIN classes c ON v.node = c.node WHERE {_INSIDE[strategy]}"


def split_pair(strategy: str, workload: str) -> str:
    return base(workload) + f"SELECT node FROM classes c WHERE NOT ({_INSIDE[strategy]})"


def sizes(workload: str) -> str:
    return base(workload) + """, lv AS (SELECT x AS v FROM l UNION SELECT x1 FROM l), rv AS (SELECT y AS v FROM r UNION SELECT y1 FROM r),
ex AS (SELECT DISTINCT e.x, e.y FROM e JOIN reach ON e.x = node JOIN lv ON lv.v = e.x JOIN rv ON rv.v = e.y),
walk(v) AS (SELECT y FROM ex UNION SELECT r.y FROM walk JOIN r ON r.y1 = walk.v),
la AS (SELECT DISTINCT x, x1 FROM l JOIN reach ON x = node), ra AS (SELECT DISTINCT y, y1 FROM r JOIN walk ON y1 = v)
SELECT (SELECT count(*) FROM reach) + (SELECT count(*) FROM walk) AS n, (SELECT count(*) FROM reach) AS n_left, (SELECT count(*) FROM walk) AS n_right,
    (SELECT count(DISTINCT x) + count(DISTINCT y) FROM ex) AS n_exit, (SELECT count(*) FROM la) + (SELECT count(*) FROM ex) + (SELECT count(*) FROM ra) AS m,
    (SELECT count(*) FROM la) AS m_left, (SELECT count(*) FROM ex) AS m_exit, (SELECT count(*) FROM ra) AS m_right"""


def cost_reach(workload: str) -> str:
    return base(workload) + "SELECT 'reach' AS phase, count(*) AS retrieved FROM (SELECT DISTINCT x, x1 FROM l) JOIN reach ON x = node"


def cost_up(workload: str) -> str:
    return base(workload) + "SELECT 'up' AS phase, count(*) AS retrieved FROM levels v JOIN (SELECT DISTINCT x, x1 FROM l) ON x = node"


def cost_pairs(workload: str) -> str:
    return base(workload) + """SELECT 'pairs' AS phase, CAST((SELECT count(*) FROM (SELECT DISTINCT x, y FROM e) JOIN reach ON x = node)
    + (SELECT count(*) FROM pairs p JOIN (SELECT DISTINCT x, x1 FROM l JOIN reach ON x = node) a ON a.x1 = p.x JOIN (SELECT DISTINCT y, y1 FROM r) b ON b.y1 = p.y) AS BIGINT) AS retrieved"""


def _sub(name: str, columns: str, query: str) -> str:
    return f"{name}{columns} AS ({query})"


def method_costs(workload: str, methods: list[str]) -> str:
    """``method, retrieved``: closed forms of what each method retrieves, from classes, distances, pairs and the sets of the descent.

    A loop that expands a node retrieves its out-arcs each time; a pair costs its
    in-arcs from the guard times its right arcs; a value of the descent above level 0
    its right arcs.
    """
    ctes = [
        "la AS (SELECT DISTINCT x, x1 FROM l JOIN reach ON x = node)",
        "ex AS (SELECT DISTINCT x, y FROM e)",
        "ra AS (SELECT DISTINCT y, y1 FROM r)",
        "arcs_all AS (SELECT count(*) AS n FROM la)",
    ]
    parts: list[str] = []
    for k, method in enumerate(methods):
        strategy, _, coupling = method.partition("_")
        inside = "c.node_class <> 'recurring'" if strategy in ("levels", "peel") else _INSIDE.get(strategy, "TRUE")
        if method == "counting":
            ctes.append(f"lp{k} AS (SELECT level, node FROM levels)")
        else:
            ctes.append(f"lp{k} AS (SELECT level, v.node FROM levels v JOIN classes c ON v.node = c.node WHERE {'FALSE' if method == 'magic' else inside})")
        if coupling == "integrated":
            ctes[-1] = f"lq{k} AS ({ctes[-1][len(f'lp{k} AS (') : -1]})"
            source = PARTS[workload][3]
            ctes.append(f"lp{k} AS (SELECT * FROM lq{k} UNION SELECT CAST(0 AS BIGINT), {source} WHERE NOT EXISTS (SELECT 1 FROM lq{k}))")
        pair = "FALSE" if method == "counting" else "TRUE" if method == "magic" else f"NOT ({inside})"
        ctes.append(f"pp{k} AS (SELECT node FROM classes c WHERE {pair})")
        guard = f"pp{k}" if coupling == "integrated" else "reach"
        ctes.append(f"into{k} AS (SELECT x, x1 FROM la JOIN {guard} ON x = node)")
        ctes.append(f"""ps{k}(x, y) AS (SELECT ex.x, ex.y FROM ex JOIN pp{k} ON ex.x = node
    UNION SELECT i.x, ra.y FROM ps{k} p JOIN into{k} i ON i.x1 = p.x JOIN ra ON ra.y1 = p.y)""")
        ctes.append(f"tr{k} AS (SELECT lp.level, ra.y FROM lp{k} lp JOIN la ON la.x = lp.node JOIN ps{k} p ON p.x = la.x1 JOIN ra ON ra.y1 = p.y{'' if coupling == 'integrated' else ' WHERE FALSE'})")
        ctes.append(f"""dn{k}(level, y) AS (SELECT * FROM (SELECT level, ex.y FROM lp{k} JOIN ex ON ex.x = node UNION SELECT level, y FROM tr{k})
    UNION SELECT level - 1, ra.y FROM dn{k} d JOIN ra ON ra.y1 = d.y WHERE level > 0)""")
        first = {
            "magic": "(SELECT n FROM arcs_all)",
            "counting": "(SELECT count(*) FROM levels v JOIN la ON la.x = v.node)",
            "levels": "(SELECT count(*) FROM levels v JOIN la ON la.x = v.node WHERE level < 2 * (SELECT n FROM k) - 1)",
            "multiple": "(SELECT n FROM arcs_all) + (SELECT count(*) FROM la JOIN classes c ON la.x = c.node WHERE node_class <> 'single')",
            "peel": f"(SELECT n FROM arcs_all) + (SELECT count(*) FROM la JOIN classes c ON la.x = c.node WHERE node_class <> 'recurring') + (SELECT count(*) FROM {'lq' if coupling == 'integrated' else 'lp'}{k} v JOIN la ON la.x = v.node)",
        }.get(strategy, "(SELECT n FROM arcs_all)")
        parts.append(f"""SELECT '{method}' AS method, CAST({first}
    + (SELECT count(*) FROM lp{k} JOIN ex ON ex.x = node)
    + (SELECT count(*) FROM ex JOIN pp{k} ON ex.x = node)
    + (SELECT count(*) FROM ps{k} p JOIN into{k} i ON i.x1 = p.x JOIN ra ON ra.y1 = p.y)
    + (SELECT count(*) FROM tr{k}) + (SELECT count(*) FROM dn{k} d JOIN ra ON ra.y1 = d.y WHERE level > 0) AS BIGINT) AS retrieved""")
    return base(workload) + ", " + ",\n".join(ctes) + "\n" + "\nUNION ALL ".join(parts)


def cost_rank(workload: str, methods: list[str]) -> str:
    return f"SELECT method, retrieved, rank() OVER (ORDER BY retrieved) AS rank FROM ({method_costs(workload, methods)})"


def literal(workload: str, methods: list[str]) -> str:
    """``method, answers, retrieved`` of a literal example."""
    found = answer(workload).replace("SELECT DISTINCT y", "SELECT string_agg(DISTINCT y, ' ' ORDER BY y) AS answers")
    return f"SELECT method, answers, retrieved FROM ({method_costs(workload, methods)}), ({found})"


def cost_touched(workload: str) -> str:
    """What the pair step retrieves if left arcs are not restricted first, and if they are."""
    step = "(SELECT count(*) FROM pairs p JOIN {} a ON a.x1 = p.x JOIN (SELECT DISTINCT y, y1 FROM r) b ON b.y1 = p.y)"
    seeds = "(SELECT count(*) FROM (SELECT DISTINCT x, y FROM e) JOIN reach ON x = node)"
    every, active = "(SELECT DISTINCT x, x1 FROM l)", "(SELECT DISTINCT x, x1 FROM l JOIN reach ON x = node)"
    return base(workload) + f"SELECT CAST({seeds} + {step.format(every)} AS BIGINT) AS touched, CAST({seeds} + {step.format(active)} AS BIGINT) AS active"


def cost_phase(phase: str, workload: str) -> str:
    """Exits and descent, or the transfer, of the multiple integrated method."""
    text = method_costs(workload, ["multiple_integrated"])
    head = text[: text.rindex("SELECT 'multiple_integrated'")]
    descent = "(SELECT count(*) FROM lp0 JOIN ex ON ex.x = node) + (SELECT count(*) FROM dn0 d JOIN ra ON ra.y1 = d.y WHERE level > 0)"
    count = "(SELECT count(*) FROM tr0)" if phase == "transfer" else descent
    return head + f"SELECT '{phase}' AS phase, CAST({count} AS BIGINT) AS retrieved"


def many_kin_climb() -> str:
    """How many values share a generation with each customer: those with a common customer, nation or region, as many steps below it."""
    return """WITH c AS (SELECT c_custkey, n_nationkey, n_regionkey FROM customer JOIN nation ON c_nationkey = n_nationkey),
n AS (SELECT n_nationkey, count(*) AS n FROM c GROUP BY 1), r AS (SELECT n_regionkey, count(*) AS n FROM c GROUP BY 1)
SELECT 'C' || c_custkey AS src, r.n FROM c JOIN r USING (n_regionkey)"""
