"""DuckDB statements that give the rows of the registered queries."""

from __future__ import annotations

_HASH, _STORE, _COMPARE, _OVER = "9e-6", "20e-6", "3e-6", "1.2"


def _lead(table: str, node: str, part: str, order: str, ahead: int = 1) -> str:
    return f"SELECT DISTINCT CAST(src AS BIGINT) AS src, CAST(dst AS BIGINT) AS dst FROM (SELECT {node} AS src, lead({node}, {ahead}) OVER ({part} ORDER BY {order}) AS dst FROM {table}) WHERE src IS NOT NULL AND dst IS NOT NULL"


#: edge views as SELECT statements
VIEWS = {
    "order_chain": _lead("orders", "o_orderkey", "PARTITION BY o_custkey", "o_orderdate, o_orderkey"),
    "event_chain": _lead("events", "event_id", "PARTITION BY user_id", "ts, event_id"),
    "event_fan": " UNION ".join(_lead("events", "event_id", "PARTITION BY user_id", "ts, event_id", k) for k in (1, 2, 3)),
    "part_tree": "SELECT CAST(p_partkey AS BIGINT) AS src, CAST(p_partkey // 2 AS BIGINT) AS dst FROM part WHERE p_partkey > 0",
    "nation_ring": "SELECT CAST(n_nationkey AS BIGINT) AS src, CAST(coalesce(lead(n_nationkey) OVER (PARTITION BY n_regionkey ORDER BY n_nationkey), min(n_nationkey) OVER (PARTITION BY n_regionkey)) AS BIGINT) AS dst FROM nation",
    "user_next": _lead("events", "user_id", "", "ts, event_id"),
    "part_next": f"SELECT * FROM ({_lead('lineitem', 'l_partkey', 'PARTITION BY l_orderkey', 'l_linenumber, l_partkey, l_suppkey')}) WHERE src <> dst",
    "nation_trade": "SELECT DISTINCT CAST(s_nationkey AS BIGINT) AS src, CAST(c_nationkey AS BIGINT) AS dst FROM lineitem JOIN supplier ON l_suppkey = s_suppkey JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey",
    "turn_chain": _lead("conversations", "conv_id * 1000 + turn", "PARTITION BY conv_id", "turn"),
    "doc_twin": "SELECT src, dst FROM (SELECT doc_id AS src, lead(doc_id) OVER (PARTITION BY md5(text) ORDER BY doc_id) AS dst FROM documents WHERE text IS NOT NULL) WHERE dst IS NOT NULL",
    "near_vec": """SELECT src, dst FROM (
  SELECT a.vec_id AS src, b.vec_id AS dst, row_number() OVER (PARTITION BY a.vec_id ORDER BY round(list_cosine_similarity(CAST(a.embedding AS DOUBLE[]), CAST(b.embedding AS DOUBLE[])), 6) DESC, b.vec_id) AS r
  FROM embeddings a JOIN embeddings b ON a.label = b.label AND a.vec_id <> b.vec_id) WHERE r <= 3""",
}
VIEWS["part_next_up"] = f"SELECT * FROM ({VIEWS['part_next']}) WHERE src < dst"


def _with(view: str, *more: str) -> str:
    """WITH clause (recursive) that names the edges e, then further tables."""
    return "WITH RECURSIVE " + ", ".join((f"e AS ({VIEWS[view]})", *more))


def _walk(depth: int, first: str = "TRUE", last: str = "TRUE") -> str:
    """Distinct ends of walks of exactly ``depth`` edges, by explicit joins."""
    tables = " ".join(f"JOIN e e{k} ON e{k - 1}.dst = e{k}.src" for k in range(2, depth + 1))
    return f"SELECT DISTINCT {depth} AS depth, e1.src AS src, e{depth}.dst AS dst FROM e e1 {tables} WHERE {first.format(x='e1.src')} AND {last.format(x=f'e{depth}.dst')}"


def _walks(depth: int, first: str = "TRUE", last: str = "TRUE") -> str:
    return " UNION ALL ".join(_walk(i, first, last) for i in range(1, depth + 1))


def _reach(view: str, constant: str, depth: bool = False, backward: bool = False, cap: int = 0) -> str:
    near, far = ("dst", "src") if backward else ("src", "dst")
    if depth:
        limit = f" AND depth < {cap}" if cap else ""
        return f"{_with(view, f'r(node, depth) AS (SELECT {far}, 1 FROM e WHERE {near} = {constant} UNION SELECT e.{far}, depth + 1 FROM r JOIN e ON r.node = e.{near} WHERE TRUE{limit})')} SELECT node, CAST(min(depth) AS INTEGER) AS depth FROM r GROUP BY node"
    return f"{_with(view, f'r(node) AS (SELECT {far} FROM e WHERE {near} = {constant} UNION SELECT e.{far} FROM r JOIN e ON r.node = e.{near})')} SELECT node FROM r"


def _closure(view: str) -> str:
    return f"{_with(view, 'r(src, dst) AS (SELECT src, dst FROM e UNION SELECT r.src, e.dst FROM r JOIN e ON r.dst = e.src)')} SELECT src, dst FROM r"


_NODES = {"order_chain": "o_orderkey) FROM orders", "event_chain": "event_id) FROM events", "part_tree": "p_partkey) FROM part", "part_next": "p_partkey) FROM part", "nation_ring": "n_nationkey) FROM nation", "nation_trade": "n_nationkey) FROM nation", "user_next": "user_id) FROM events"}


def _goals(view: str) -> tuple[str, str]:
    walk = " UNION ALL SELECT x.src + 100, x.src, z.dst FROM e x JOIN e y ON x.dst = y.src JOIN e z ON y.dst = z.src WHERE x.src < 20"
    return (
        f"nodes AS (SELECT count(DISTINCT {_NODES[view].replace(') FROM', ') AS n FROM')})",
        "g AS (SELECT k AS qid, k AS a, (7 * k + 3) % n AS c FROM range(20) t(k), nodes UNION ALL SELECT k + 200, k, n + k FROM range(5) t(k), nodes" + (walk if view in ("order_chain", "event_chain", "part_tree") else "") + ")",
    )


_GOALS = {v: _goals(v) for v in _NODES}


def _verify(view: str, cap: int) -> str:
    walk = f"r(qid, node, depth) AS (SELECT qid, dst, 1 FROM g JOIN e ON e.src = a UNION SELECT qid, e.dst, depth + 1 FROM r JOIN e ON r.node = e.src WHERE depth < {cap})"
    return f"{_with(view, *_GOALS[view], walk)} SELECT CAST(g.qid AS BIGINT) AS qid, CAST(min(depth) AS INTEGER) AS depth FROM r JOIN g ON r.qid = g.qid AND r.node = g.c GROUP BY g.qid"


def _waves(view: str, levels: int) -> str:
    parts = []
    for name, start, near, far in (("f", "0", "src", "dst"), ("b", "7", "dst", "src")):
        parts.append(f"{name}(node, level) AS (SELECT {far}, 1 FROM e WHERE {near} = {start} UNION SELECT e.{far}, level + 1 FROM {name} JOIN e ON {name}.node = e.{near} WHERE level < {levels})")
    return f"{_with(view, *parts)} SELECT CAST(level AS INTEGER) AS level, n AS fwd_rows, m AS bwd_rows FROM (SELECT level, count(*) AS n FROM f GROUP BY level) JOIN (SELECT level, count(*) AS m FROM b GROUP BY level) USING (level)"


_ITEM = "SELECT DISTINCT CAST(l_orderkey AS BIGINT) AS src, CAST(l_partkey AS BIGINT) AS dst FROM lineitem"
_TRIPLES = {
    "orders_parts": (VIEWS["order_chain"], _ITEM, VIEWS["part_tree"]),
    "same_gen": (VIEWS["part_tree"], "SELECT CAST(p_partkey AS BIGINT) AS src, CAST(p_partkey AS BIGINT) AS dst FROM part WHERE p_size % 2 = 0", f"SELECT dst AS src, src AS dst FROM ({VIEWS['part_tree']})"),
    "cyclic": tuple(f"SELECT CAST(n_nationkey AS BIGINT) AS src, CAST({x} AS BIGINT) AS dst FROM nation" for x in ("(n_nationkey + 5) % 25", "n_nationkey", "(n_nationkey + 1) % 25")),
    "event_user": (VIEWS["event_chain"], "SELECT event_id AS src, user_id AS dst FROM events", VIEWS["user_next"]),
}


def _linear(triple: str, start: str, cap: int = 0, out: str = "SELECT DISTINCT src, node AS dst FROM s WHERE left_ = 0") -> str:
    m, f, p = _TRIPLES[triple]
    limit = f" WHERE i < {cap}" if cap else ""
    tables = [
        f"m AS ({m})", f"f AS ({f})", f"p AS ({p})",
        f"up(src, i, node) AS (SELECT m.src, 1, m.dst FROM m WHERE m.src IN ({start}) UNION SELECT up.src, i + 1, m.dst FROM up JOIN m ON up.node = m.src{limit})",
        "s(src, left_, node) AS (SELECT up.src, i - 1, f.dst FROM up JOIN f ON up.node = f.src UNION SELECT s.src, left_ - 1, p.dst FROM s JOIN p ON s.node = p.src WHERE left_ > 0)",
    ]
    return f"WITH RECURSIVE {', '.join(tables)} {out}"


_FIXPOINT = (
    "WITH RECURSIVE m AS ({0}), f AS ({1}), p AS ({2}), s(src, dst) AS (SELECT m.src, f.dst FROM m JOIN f ON m.dst = f.src UNION SELECT m.src, p.dst FROM s JOIN m ON m.dst = s.src JOIN p ON p.src = s.dst) SELECT src, dst FROM s WHERE src < 5"
).format(*_TRIPLES["cyclic"])

_LAST = (
    "WITH RECURSIVE m AS ({0}), f AS ({1}), p AS ({2}), dn(dst, k, node) AS (SELECT c, 0, c FROM range(5) t(c) UNION SELECT dn.dst, k + 1, p.src FROM dn JOIN p ON p.dst = dn.node),"
    " s(dst, left_, node) AS (SELECT dn.dst, k + 1, f.src FROM dn JOIN f ON f.dst = dn.node UNION SELECT s.dst, left_ - 1, m.src FROM s JOIN m ON m.dst = s.node WHERE left_ > 0) SELECT DISTINCT node AS src, CAST(dst AS BIGINT) AS dst FROM s WHERE left_ = 0"
).format(*_TRIPLES["orders_parts"])

_BOTH = (
    "WITH RECURSIVE m AS ({0}), f AS ({1}), p AS ({2}), g AS (SELECT k AS qid, n - 1 - k AS a, (n - 1 - k) // 2 - k % 3 AS c FROM range(20) t(k), (SELECT count(*) AS n FROM part)),"
    " up(qid, i, node) AS (SELECT qid, 1, m.dst FROM g JOIN m ON m.src = a UNION SELECT qid, i + 1, m.dst FROM up JOIN m ON up.node = m.src),"
    " dn(qid, k, node) AS (SELECT qid, 0, c FROM g UNION SELECT qid, k + 1, p.src FROM dn JOIN p ON p.dst = dn.node)"
    " SELECT DISTINCT CAST(up.qid AS BIGINT) AS qid, CAST(i AS INTEGER) AS depth FROM up JOIN f ON f.src = up.node JOIN dn ON dn.qid = up.qid AND dn.k + 1 = i AND dn.node = f.dst"
).format(*_TRIPLES["same_gen"])


def _selectivity(view: str) -> str:
    return f"SELECT '{view}' AS view, (SELECT count(*) FROM e) AS edges, CAST((SELECT count(*) FROM e x JOIN e y ON x.dst = y.src) AS BIGINT) AS pairs FROM (SELECT 1)".replace("e x", f"({VIEWS[view]}) x").replace("e y", f"({VIEWS[view]}) y").replace("FROM e)", f"FROM ({VIEWS[view]}))")


_GRID = "p AS (SELECT n, b, 1.0 AS jn, CAST(1.0 AS DOUBLE) / n AS j, n // b AS k1, (n // 10) // b AS k2, CAST(0.00025 AS DOUBLE) * b AS t FROM (VALUES (10000), (200000), (400000), (600000), (800000)) x(n), (VALUES (20), (40), (60), (80), (100)) y(b))"
#: sizes of the base and of its selection by fifths of the parts
_SIZES = "sizes AS (SELECT f, count(*) AS n, count(*) FILTER (WHERE l_orderkey % 10 = 0) AS chosen FROM lineitem, range(1, 6) w(f) WHERE l_orderkey IS NOT NULL AND ((l_partkey % 5) + 5) % 5 < f GROUP BY f)"
_SIZED = f"{_SIZES}, p AS (SELECT n, b, 1.0 AS jn, CAST(1.0 AS DOUBLE) / n AS j, n // b AS k1, chosen // b AS k2, CAST(0.00025 AS DOUBLE) * b AS t FROM sizes, (VALUES (20), (40), (60), (80), (100)) y(b) WHERE chosen >= b)"
_POINTS = f"{_SIZED}, q AS (SELECT *, k1 * s // 100 AS x FROM p, range(1, 101) r(s))"
_TWO = f"2 * (t + b * ({_HASH} + {_STORE}))"
_ONE = f"t + b * {_HASH}"
_CMP = f"{_OVER} * b * {_COMPARE}"


def _proc(x: str) -> str:
    """Time of the first steps, by adding up the cost of each one."""
    return f"(SELECT sum(CASE WHEN i > k2 THEN {_ONE} + {_CMP} + 2 * {_STORE} * j * b * b * k2 ELSE {_TWO} + CASE WHEN i = 1 THEN 1 ELSE 2 END * {_CMP} + 2 * {_STORE} * j * b * b * (2 * i - 1) END) FROM range(1, {x} + 1) z(i))"


_BLOCK_FORM = """
e AS ({chain}),
base AS (SELECT src, dst, (row_number() OVER (ORDER BY (src * 2654435761) % 4294967296, src, dst) - 1) // {b} + 1 AS block_no FROM e),
seeds AS (SELECT src, dst, (row_number() OVER (ORDER BY (dst * 2654435761) % 4294967296, dst, src) - 1) // {b} + 1 AS block_no FROM e WHERE src % 10 = 0),
pairs AS (SELECT greatest(base.block_no, seeds.block_no) AS step FROM base JOIN seeds ON base.src = seeds.dst),
steps AS (SELECT step, count(*) AS rows_, CAST(sum(count(*)) OVER (ORDER BY step) AS BIGINT) AS cum FROM pairs GROUP BY step)"""
_BLOCKS = _BLOCK_FORM.format(chain=VIEWS["event_chain"], b=20)


def _curve(view: str, b: int, out: str = "SELECT CAST(step AS BIGINT) AS step, rows, cum_rows, predicted FROM curve") -> str:
    fan = "j AS (SELECT (SELECT count(*) FROM e x JOIN e y ON x.dst = y.src) AS pairs, (SELECT count(*) FROM e) AS n, (SELECT max(block_no) FROM seeds) AS k2)"
    curve = f"curve AS (SELECT step, CAST(rows_ AS BIGINT) AS rows, cum AS cum_rows, round(round(pairs / n, 6) / n * {b} * {b} * least(step, k2) * step, 6) AS predicted FROM steps, j)"
    return f"WITH {_BLOCK_FORM.format(chain=VIEWS[view], b=b)}, {fan}, {curve} {out}"


def _measured(runs: dict[int, tuple[str, int]], depths: list[int]) -> str:
    """First and last step of the answers between tenths of the nodes; walks keep the least step of each pair and depth."""
    parts = []
    for tag, (view, b) in runs.items():
        tables = [f"e AS ({view})", f"base AS (SELECT src, dst, (row_number() OVER (ORDER BY (src * 2654435761) % 4294967296, src, dst) - 1) // {b} + 1 AS block_no FROM e)"]
        tables.append("w1 AS (SELECT src AS a, dst AS node, block_no AS step FROM base WHERE src % 10 = 0)")
        tables += [f"w{k} AS (SELECT a, dst AS node, min(greatest(step, block_no)) AS step FROM w{k - 1} JOIN base ON node = src GROUP BY a, dst)" for k in range(2, max(depths) + 1)]
        rows = " UNION ALL ".join(f"SELECT {i} AS depth, count(*) AS answers, min(step) AS f, max(step) AS l FROM w{i} WHERE node % 10 = 0" for i in depths)
        parts.append(f"SELECT * FROM (WITH {', '.join(tables)} SELECT {tag} AS run, depth, answers, f, l, (depth + 1) // 2 * (SELECT max(block_no) FROM base) AS bs FROM ({rows}))")
    return "SELECT CAST(run AS INTEGER) AS run, CAST(depth AS INTEGER) AS depth, answers, CAST(f AS BIGINT) AS first_step, CAST(l AS BIGINT) AS last_step, CAST(bs AS BIGINT) AS barrier_step, round(bs / f, 6) AS ratio FROM (" + " UNION ALL ".join(parts) + ")"


def _fan(k: int) -> str:
    return " UNION ".join(_lead("events", "event_id", "PARTITION BY user_id", "ts, event_id", i) for i in range(1, k + 1))


# closed forms of the cost model
_LP = "p AS (SELECT 200000 AS n, b, jn, jn / 200000 AS j, CAST(200000 // b AS DOUBLE) AS k1, CAST(20000 // b AS DOUBLE) AS k2, CAST(0.00025 AS DOUBLE) * b AS t FROM (VALUES (20), (100)) y(b), (VALUES (CAST(0.5 AS DOUBLE)), (CAST(1 AS DOUBLE)), (CAST(2 AS DOUBLE))) z(jn))"

_LM = f"{_SIZES}, p AS (SELECT n, b, jn, jn / n AS j, CAST(n // b AS DOUBLE) AS k1, CAST(chosen // b AS DOUBLE) AS k2, CAST(0.00025 AS DOUBLE) * b AS t FROM sizes, (VALUES (20), (100)) y(b), (VALUES (CAST(0.5 AS DOUBLE)), (CAST(1 AS DOUBLE)), (CAST(2 AS DOUBLE))) z(jn) WHERE f = 2 AND chosen >= b)"


def _w(m: str) -> str:
    return f"(k2 * pow(jn, {m} - 1))"


def _need(y: str, small: str, large: str) -> str:
    return f"least(ceil(CASE WHEN sqrt(({y}) / (j * b)) <= {small} + 1e-9 THEN sqrt(({y}) / (j * b)) ELSE ({y}) / (j * b * {small}) END - 1e-6), {large})"


def _eat(x: str, small: str) -> str:
    out = f"2 * {_STORE} * j * b * b"
    both = f"least({x}, {small}) * 2 * (t + b * ({_HASH} + {_STORE})) + (2 * least({x}, {small}) - 1) * {_OVER} * b * {_COMPARE} + {out} * least({x}, {small}) * least({x}, {small})"
    return f"(CASE WHEN {x} >= 1 THEN {both} + greatest({x} - {small}, 0) * (t + b * {_HASH} + {_OVER} * b * {_COMPARE} + {out} * {small}) ELSE 0 END)"


def _made(requests: str, grid: str = _LP) -> str:
    """Tables that end in made(b, jn, kind, id, t): production times of the requested (kind, id, level, blocks)."""
    w = _w("k")
    down = f"least({_need('y', f'least({w}, k1)', 'k1')}, {w})"
    return (
        f"{grid}, req AS ({requests}), chain AS (SELECT * FROM req UNION ALL SELECT b, jn, kind, id, k - 1, {down} FROM chain JOIN p USING (b, jn) WHERE k > 1),"
        f" made AS (SELECT b, jn, kind, id, {_eat(_need('y', 'k2', 'k1'), 'k2')} AS t FROM chain JOIN p USING (b, jn) WHERE k = 1)"
    )


_FIRST = _need("1.0", f"least({_w('q')}, k1)", "k1")
_RESPONSES = (  # response of the growth operations, level by level
    f"SELECT b, jn, 'g' AS kind, q AS id, q - 1 AS k, least({_FIRST}, {_w('q')}) AS y FROM p, range(2, 17) r(q) UNION ALL SELECT b, jn, 'o', q, q - 1, CAST(1 AS DOUBLE) FROM p, range(2, 18) r(q)"
)
_GROW = f"start AS (SELECT b, jn, {_eat(_FIRST.replace('q - 1', '1 - 1'), 'k2')} AS t FROM p), grow AS (SELECT s.b, s.jn, m, s.t + coalesce((SELECT sum(CASE WHEN kind = 'g' THEN x.t ELSE -x.t END) FROM made x WHERE x.b = s.b AND x.jn = s.jn AND kind IN ('g', 'o') AND id <= m), 0) AS t FROM start s, range(1, 17) r(m))"


def _literal() -> str:
    large, small = f"greatest({_w('((i + 1) // 2)')}, {_w('(i // 2)')})", f"least({_w('((i + 1) // 2)')}, {_w('(i // 2)')})"
    first, last = _need("1.0", small, large), _w("((i + 1) // 2)")
    critical = "(SELECT min(x) FROM range(1, CAST(k2 AS BIGINT) + 1) r(x) WHERE jn * b * (2 * x - 1) > n * (1 + 1e-12))"
    point = f"least(greatest(floor(coalesce(j * b * {critical} * {critical}, {last}) + 1e-9), 1.0), {last})"
    asked = f"{_RESPONSES} UNION ALL SELECT b, jn, 'a', i, (i + 1) // 2 - 1, least({first}, {last}) FROM p, range(3, 33) r(i) UNION ALL SELECT b, jn, 'x', i, (i + 1) // 2 - 1, {point} FROM p, range(3, 33) r(i)"
    part = lambda kind, id_: f"(SELECT x.t FROM made x WHERE x.b = p.b AND x.jn = p.jn AND kind = '{kind}' AND id = {id_})"
    base = "(SELECT x.t FROM grow x WHERE x.b = p.b AND x.jn = p.jn AND m = (i + 1) // 2 - 1)"
    response = f"CASE WHEN i <= 2 THEN {_eat(first, small)} ELSE {base} + {part('a', 'i')} - {part('o', '(i + 1) // 2')} END"
    execution = f"CASE WHEN i <= 2 THEN {_eat(large, small)} ELSE {base} + {part('x', 'i')} + {_eat(large, small)} - {_eat(f'least({point}, {large})', small)} END"
    return f"WITH RECURSIVE {_made(asked, _LM)}, {_GROW} SELECT CAST(n AS BIGINT) AS n, CAST(b AS INTEGER) AS b, jn, CAST(i AS INTEGER) AS depth, round({response}, 4) AS response, round({execution}, 4) AS execution FROM p, range(2, 33) r(i)"


def _production() -> str:
    asked = f"{_RESPONSES} UNION ALL SELECT b, jn, 'y' || CAST(v AS VARCHAR), q, q, CAST(v AS DOUBLE) FROM p, range(1, 17) r(q), (VALUES (1), (10), (100)) s(v)"
    return f"WITH RECURSIVE {_made(asked)}, {_GROW} SELECT CAST(200000 AS BIGINT) AS n, CAST(x.b AS INTEGER) AS b, x.jn, CAST(id AS INTEGER) AS level, CAST(substr(kind, 2) AS INTEGER) AS y, round(x.t, 4) AS t, round(grow.t, 4) AS response FROM made x JOIN grow ON grow.b = x.b AND grow.jn = x.jn AND m = id WHERE kind LIKE 'y%'"


def _tree_sizes() -> str:
    """Distinct pairs of the sub-chains that each tree for depth 6 builds."""
    chains = {"shared": ("b2f", "b3f", "f2b", "f3b", "b6b"), "balanced": ("b2f", "b3f", "f2f", "f3b", "b6b"), "left_deep": ("b2f", "b3f", "b4f", "b5f", "b6b")}
    one = lambda c: _walk(int(c[1]), _TENTH if c[0] == "b" else "TRUE", _TENTH if c[2] == "b" else "TRUE")
    return _with("order_chain") + " " + " UNION ALL ".join(f"SELECT '{policy}' AS policy, '{c}' AS op, (SELECT count(*) FROM ({one(c)})) AS rows" for policy, cs in chains.items() for c in cs)

_ROLLUP = "WITH " + ", ".join(f"e{k} AS ({VIEWS[v]})" for k, v in enumerate(("order_chain", "part_tree", "nation_ring"))) + ", w AS (" + " UNION ALL ".join(
    f"SELECT '{v}' AS view, depth FROM ({_walks(4).replace('FROM e e1', f'FROM e{n} e1').replace('JOIN e e', f'JOIN e{n} e')})" for n, v in enumerate(("order_chain", "part_tree", "nation_ring"))
) + ") SELECT view, CAST(depth AS INTEGER) AS depth, count(*) AS n FROM w GROUP BY ROLLUP (view, depth)"

_TENTH = "{x} % 10 = 0"


def _report(form: str) -> str:
    return _ROLLUP.replace("GROUP BY ROLLUP", f"GROUP BY {form}")


def oracle_sql() -> dict[str, str]:
    ring, orders = _closure("nation_ring"), "SELECT k FROM range(20) t(k)"
    tree = f"{_with('order_chain')} SELECT src, dst FROM ({_walk(6, _TENTH, _TENTH)})"
    mode = _verify("order_chain", 1000)
    g1 = _linear("orders_parts", orders)
    text = f"{_with('nation_ring')} SELECT DISTINCT src FROM ({_walks(4, last='{x} = 3')})"
    nice = lambda sql: f"SELECT CAST(depth AS INTEGER) AS depth, src, dst FROM ({sql})"
    return {
        **{f"edges_{v}": sql for v, sql in VIEWS.items()},
        "edges_within": "SELECT event_id AS src, nxt AS dst FROM (SELECT event_id, ts, lead(event_id) OVER w AS nxt, lead(ts) OVER w AS t2 FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)) WHERE epoch_us(t2) - epoch_us(ts) <= 3600000000",
        "edges_props_label": "SELECT src, dst, k FROM (SELECT event_id AS src, lead(event_id) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS dst, json_extract_string(props, '$.k') AS k FROM events) WHERE dst IS NOT NULL",
        "edges_page_tokens": r"""SELECT DISTINCT page_id, regexp_extract(h, '([A-Za-z0-9]+)[^A-Za-z0-9]*$', 1) AS token FROM (SELECT page_id, unnest(regexp_extract_all(html, 'href="([^"]*)"', 1)) AS h FROM pages)""",
        "bind_bf": f"{_with('part_next')} SELECT src, dst FROM e WHERE src = 0",
        "bind_fb": f"{_with('part_next')} SELECT src, dst FROM e WHERE dst = 7",
        "bind_bb": f"{_with('part_next')} SELECT src, dst FROM e WHERE src = 0 AND dst = 7",
        "bind_tenth": f"{_with('event_chain')} SELECT src, dst FROM e WHERE src % 10 = 0",
        "compose_once": f"{_with('user_next')} SELECT DISTINCT x.src, y.dst FROM e x JOIN e y ON x.dst = y.src",
        "build_probe": f"{_with('event_chain')} SELECT x.src AS start, x.dst AS mid, y.dst AS \"end\" FROM e x JOIN e y ON x.dst = y.src WHERE y.dst % 10 = 0",
        "resolvent_bf": f"{_with('order_chain')} {nice(_walks(8, '{x} < 50'))}",
        "resolvent_fb": f"{_with('part_tree')} {nice(_walks(6, last='{x} < 10'))}",
        "resolvent_ff": f"{_with('nation_ring')} {nice(_walks(6))}",
        "resolvent_bb": f"{_with('user_next', *_GOALS['user_next'], 'r(qid, node, depth) AS (SELECT qid, dst, 1 FROM g JOIN e ON e.src = a UNION SELECT qid, e.dst, depth + 1 FROM r JOIN e ON r.node = e.src WHERE depth < 6)')} SELECT CAST(g.qid AS BIGINT) AS qid, CAST(depth AS INTEGER) AS depth FROM r JOIN g ON r.qid = g.qid AND r.node = g.c",
        "resolvent_sizes": f"{_with('event_chain', 'r(src, dst, depth) AS (SELECT src, dst, 1 FROM e UNION SELECT r.src, e.dst, depth + 1 FROM r JOIN e ON r.dst = e.src WHERE depth < 32)')} SELECT CAST(depth AS INTEGER) AS depth, count(*) AS n FROM r GROUP BY depth",
        "resolvent_by_text": text,
        "resolvent_by_sql": text,
        "reach_from_event": _reach("event_chain", "0", True),
        "reach_from_order": _reach("order_chain", "0", True),
        "reach_from_user": _reach("user_next", "0"),
        "reach_from_part": _reach("part_next", "0"),
        "reach_to_root": _reach("part_tree", "0", backward=True),
        "reach_to_order": _reach("order_chain", "(SELECT max(dst) FROM e)", backward=True),
        "least_depth_user": _reach("user_next", "0", True, cap=10),
        "closure_order": _closure("order_chain"),
        "closure_tree": _closure("part_tree"),
        "closure_ring": ring,
        "closure_trade": _closure("nation_trade"),
        "closure_event": _closure("event_chain"),
        "verify_order": mode,
        "verify_ring": _verify("nation_ring", 12),
        "verify_user": _verify("user_next", 8),
        "verify_part": _verify("part_next", 8),
        "verify_event": _verify("event_chain", 1000),
        "verify_tree": _verify("part_tree", 1000),
        "verify_trade": _verify("nation_trade", 8),
        "verify_levels": _waves("part_next", 4),
        "walk_counts": f"{_with('user_next')}, c1 AS (SELECT src, dst, CAST(1 AS HUGEINT) AS n FROM e), " + ", ".join(f"c{k} AS (SELECT c.src, e.dst, sum(n) AS n FROM c{k - 1} c JOIN e ON c.dst = e.src GROUP BY 1, 2)" for k in (2, 3, 4)) + " SELECT * FROM (" + " UNION ALL ".join(f"SELECT src, dst, CAST({k} AS INTEGER) AS depth, CAST(n AS BIGINT) AS walks FROM c{k}" for k in (1, 2, 3, 4)) + ")",
        "walk_paths": f"{_with('part_tree', chr(114) + '(src, path, depth) AS (SELECT src, src || chr(62) || dst, 1 FROM e WHERE dst = 0 UNION ALL SELECT e.src, e.src || chr(62) || r.path, depth + 1 FROM r JOIN e ON e.dst = r.src)')} SELECT src, path FROM r",
        "serial_queue": _verify("nation_ring", 6),
        "serial_queue_order": mode,
        "serial_queue_part": _verify("part_next", 8),
        "serial_reach_tree": _reach("part_tree", "0", backward=True),
        "serial_reach_ring": _reach("nation_ring", "3", backward=True),
        "serial_reach_part": _reach("part_next", "7", backward=True),
        "reach_to_ring": _reach("nation_ring", "3", backward=True),
        "reach_to_part": _reach("part_next", "7", backward=True),
        "independent": _verify("nation_ring", 6),
        "independent_order": _verify("order_chain", 6),
        "independent_part": _verify("part_next", 6),
        "double_wavefront": _verify("nation_ring", 6),
        "double_wavefront_order": mode,
        "double_wavefront_part": _verify("part_next", 8),
        "single_wavefront": mode,
        "single_wavefront_part": _verify("part_next", 8),
        "naive_rounds": ring,
        "naive_rounds_order": _closure("order_chain"),
        "tree_t6_sizes": _tree_sizes(),
        "tree_t6_shared": tree,
        "tree_t6_balanced": tree,
        "tree_t6_left_deep": tree,
        "squaring_ring": ring,
        "squaring_order": _closure("order_chain"),
        "recursive_cte_tree": _closure("part_tree"),
        "mode_barrier": mode,
        "mode_unrolled": mode,
        "linear_orders_parts": g1,
        "linear_counter": _linear("same_gen", "SELECT p_partkey FROM part ORDER BY p_partkey DESC LIMIT 10"),
        "linear_levelwise": g1,
        "linear_nested": g1,
        "linear_same_gen": _linear("same_gen", "SELECT p_partkey FROM part ORDER BY p_partkey DESC LIMIT 10"),
        "linear_cyclic": _FIXPOINT,
        "linear_event_user": _linear("event_user", "SELECT k FROM range(5) t(k)", 5),
        "linear_both_bound": _BOTH,
        "linear_last_bound": _LAST,
        "linear_as_closure": _closure("order_chain"),
        "indirect_rewritten": g1,
        "fixpoint_mutual": f"{_with('part_tree', 'r(node, odd) AS (SELECT src, TRUE FROM e WHERE dst = 0 UNION SELECT e.src, NOT odd FROM r JOIN e ON e.dst = r.node)')} SELECT node FROM r WHERE odd",
        "join_selectivity": "SELECT view, edges, pairs, round(pairs / edges, 6) AS j_times_n FROM (" + " UNION ALL ".join(_selectivity(v) for v in ("order_chain", "event_chain", "part_tree", "nation_ring", "user_next", "part_next", "nation_trade", "turn_chain", "doc_twin")) + ")",
        "selection_factor": f"{_with('event_chain')} SELECT count(*) AS total, count(*) FILTER (src % 10 = 0) AS selected, round(count(*) FILTER (src % 10 = 0) / count(*), 6) AS factor FROM e",
        "cost_barrier": f"WITH {_SIZED} SELECT CAST(n AS BIGINT) AS n, CAST(b AS INTEGER) AS b, round(k2 * (t + b * ({_HASH} + {_STORE})), 6) AS build, round(k1 * (t + b * ({_HASH} + {_OVER} * {_COMPARE})), 6) AS probe, round(2 * {_STORE} * j * k1 * k2 * b * b, 6) AS emit, round(k2 * (t + b * ({_HASH} + {_STORE})) + k1 * (t + b * ({_HASH} + {_OVER} * {_COMPARE})) + 2 * {_STORE} * j * k1 * k2 * b * b, 6) AS total FROM p",
        "cost_steps": f"WITH {_GRID} SELECT CAST(i AS INTEGER) AS step, round(CASE WHEN i > k2 THEN {_ONE} ELSE {_TWO} END, 6) AS t_in, round(CASE WHEN i = 1 OR i > k2 THEN {_CMP} ELSE 2 * {_CMP} END, 6) AS t_cmp, round(2 * {_STORE} * j * b * b * CASE WHEN i > k2 THEN k2 ELSE 2 * i - 1 END, 6) AS t_out FROM p, range(1, 501) r(i) WHERE n = 10000 AND b = 20",
        "cost_curve": f"WITH {_POINTS} SELECT CAST(n AS BIGINT) AS n, CAST(b AS INTEGER) AS b, CAST(x AS BIGINT) AS step, round(j * b * least(x, k2) * x, 6) AS blocks FROM q",
        "cost_critical": f"WITH {_SIZED}, g AS (SELECT n, b, k2, CAST(v AS DOUBLE) AS jn FROM p, (VALUES (0.5), (1.0), (20.0), (200.0)) w(v)) SELECT CAST(n AS BIGINT) AS n, CAST(b AS INTEGER) AS b, jn, (SELECT min(x) FROM range(1, k2 + 1) r(x) WHERE jn * b * (2 * x - 1) > n * (1 + 1e-12)) AS bc FROM g",
        "cost_proc": f"WITH {_POINTS} SELECT CAST(n AS BIGINT) AS n, CAST(b AS INTEGER) AS b, CAST(x AS BIGINT) AS x, round(coalesce({_proc('x')}, 0), 6) AS t FROM q",
        "cost_first_block": f"WITH {_SIZED}, q AS (SELECT *, (SELECT min(x) FROM range(1, k1 + 1) r(x) WHERE j * b * least(x, k2) * x >= 1 - 1e-6) AS x FROM p) SELECT CAST(n AS BIGINT) AS n, CAST(b AS INTEGER) AS b, CAST(x AS BIGINT) AS x, round({_proc('x')}, 6) AS t FROM q",
        "cost_average_rate": f"WITH {_POINTS} SELECT CAST(n AS BIGINT) AS n, CAST(b AS INTEGER) AS b, round(max(abs(j * b * least(x, k2) * x - x * (j * b * k2 * k1) / k1)), 6) AS max_gap FROM q GROUP BY n, b",
        "sharing_counts": "SELECT CAST(d AS INTEGER) AS d, CAST((d - 1) + greatest((d + 1) // 2 - 1, 0) + greatest(d // 2 - 1, 0) AS INTEGER) AS shared, CAST(d * (d - 1) // 2 AS INTEGER) AS unshared FROM range(1, 33) r(d)",
        "level_profile": "SELECT CAST(m AS INTEGER) AS level, CAST(CASE WHEN m = 1 THEN 3 WHEN m = 16 THEN 2 ELSE 4 END AS INTEGER) AS ops FROM range(1, 17) r(m)",
        "cost_full_scan": f"WITH {_SIZED}, q AS (SELECT n, b, k1 * t + k2 * b * ({_HASH} + {_STORE}) AS build, k1 * (t + b * ({_HASH} + {_OVER} * {_COMPARE})) AS probe, 2 * {_STORE} * j * k1 * k2 * b * b AS emit FROM p) SELECT CAST(n AS BIGINT) AS n, CAST(b AS INTEGER) AS b, round(build, 6) AS build, round(probe, 6) AS probe, round(emit, 6) AS emit, round(build + probe + emit, 6) AS total FROM q",
        "cost_literal": _literal(),
        "cost_production": _production(),
        "result_fanout": "SELECT 'f1f' AS result, CAST(30 AS INTEGER) AS readers UNION ALL SELECT 'b' || k || 'f', CAST(CASE WHEN k IN (1, 16) THEN 2 ELSE 3 END AS INTEGER) FROM range(1, 17) r(k) UNION ALL SELECT 'f' || k || 'b', CAST(CASE WHEN k = 16 THEN 1 ELSE 3 END AS INTEGER) FROM range(1, 17) r(k)",
        "measured_depth": _measured({20: (VIEWS["event_chain"], 20)}, list(range(1, 33))),
        "measured_blocks": _measured({b: (VIEWS["event_chain"], b) for b in (20, 40, 60, 80, 100)}, [4, 6, 8, 24, 32]),
        "measured_fan": _measured({k: (_fan(k), 20) for k in (1, 2, 3)}, [2, 3, 4, 6, 8]),
        "measured_size": _measured({q: (_lead(f"(SELECT * FROM events WHERE user_id % 4 < {q})", "event_id", "PARTITION BY user_id", "ts, event_id"), 20) for q in (1, 2, 3, 4)}, [8, 24, 32]),
        "block_join_steps": _curve("event_chain", 20),
        "block_join_steps_40": _curve("event_chain", 40),
        "block_join_order": _curve("order_chain", 20),
        "curve_gap": " UNION ALL ".join(f"SELECT * FROM ({_curve(v, b, f'SELECT {chr(39)}{v}{chr(39)} AS view, CAST({b} AS INTEGER) AS b, round(max(abs(cum_rows - predicted)) / max(cum_rows), 6) AS gap FROM curve')})" for v, b in (("event_chain", 20), ("event_chain", 40), ("order_chain", 20))),
        "event_windows": "SELECT epoch_us(time_bucket(INTERVAL 1 HOUR, ts)) AS start, event_type, count(*) AS n FROM events GROUP BY 1, 2",
        "event_sessions": "SELECT user_id, epoch_us(min(ts)) AS start, count(*) AS n FROM (SELECT *, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS s FROM (SELECT *, CASE WHEN ts < lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) + INTERVAL 1 HOUR THEN 0 ELSE 1 END AS fresh FROM events)) GROUP BY user_id, s",
        "output_blocks": f"WITH {_BLOCKS}, total AS (SELECT max(cum) AS t FROM steps) SELECT CAST(k AS BIGINT) AS block_no, CAST(coalesce((SELECT min(step) FROM steps WHERE cum >= 20 * k), (SELECT max(step) FROM steps)) AS BIGINT) AS emit_step FROM total, range(1, CAST(ceil(t / 20) AS BIGINT) + 1) r(k)",
        "stored_rows": f"WITH {_BLOCKS}, ends AS (SELECT least((SELECT max(block_no) FROM base), (SELECT max(block_no) FROM seeds)) AS k) SELECT CAST(s AS BIGINT) AS step, (SELECT count(*) FROM base, ends WHERE block_no <= least(s, k)) AS stored_r1, (SELECT count(*) FROM seeds, ends WHERE block_no <= least(s, k)) AS stored_r2 FROM (SELECT DISTINCT block_no AS s FROM base UNION SELECT block_no FROM seeds)",
        "report_rollup": _ROLLUP,
        "report_cube": _report("CUBE"),
        "top_fanout": f"{_with('part_next')} SELECT src, count(*) AS n FROM e GROUP BY src ORDER BY n DESC, src LIMIT 10",
        "flow_verify": f"{_with('order_chain', *_GOALS['order_chain'], 'r(qid, node, depth) AS (SELECT qid, dst, 1 FROM g JOIN e ON e.src = a UNION SELECT qid, e.dst, depth + 1 FROM r JOIN e ON r.node = e.src WHERE depth < 3)')} SELECT CAST(g.qid AS BIGINT) AS qid, CAST(depth AS INTEGER) AS depth FROM r JOIN g ON r.qid = g.qid AND r.node = g.c",
        "flow_fused": f"{_with('order_chain', *_GOALS['order_chain'], 'r(qid, node, depth) AS (SELECT qid, dst, 1 FROM g JOIN e ON e.src = a UNION SELECT qid, e.dst, depth + 1 FROM r JOIN e ON r.node = e.src WHERE depth < 3)')} SELECT DISTINCT CAST(g.qid AS BIGINT) AS qid FROM r JOIN g ON r.qid = g.qid AND r.node = g.c WHERE depth = 3",
        "flow_compose": f"{_with('event_chain')} SELECT DISTINCT x.src, y.dst FROM e x JOIN e y ON x.dst = y.src",
        "flow_event_edges": VIEWS["event_chain"],
    }
