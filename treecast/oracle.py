"""Subscriptions as relational SQL over a node table, for DuckDB: an evaluation that shares nothing with the engine."""

from __future__ import annotations

from treecast.lang.paths import PathExpr, Pred, extend
from treecast.lang.subscriptions import Let, Subscription
from treecast.sources.levels import TreeSpec, duckdb_nodes


def _test(p: Pred, n: str) -> str:
    value = {"attr": f"{n}.attrs['{p.name}']", "text": f"{n}.text", "position": f"{n}.pos"}[p.kind]
    op = {"!=": "<>"}.get(p.op, p.op)
    return f"TRY_CAST({value} AS DOUBLE) {op} {float(p.value)!r}" if p.numeric else f"{value} {op} '{p.value.replace(chr(39), 2 * chr(39))}'"


def path_sql(path: PathExpr, first: str = "", prefix: str = "s") -> tuple[str, str, str]:
    """FROM list, conditions, and alias of the last step. first: alias of the node that a relative path starts from."""
    tables, tests, before = [], [], first
    for i, step in enumerate(path.steps, 1):
        n = f"{prefix}{i}"
        tables.append(f"n {n}")
        if before:
            tests.append(f"{n}.msg_id = {before}.msg_id AND {n}.pre > {before}.pre AND {n}.pre <= {before}.\"end\"")
            if step.axis == "child":
                tests.append(f"{n}.parent = {before}.pre")
        elif step.axis == "child":
            tests.append(f"{n}.level = 1")
        if step.label != "*":
            tests.append(f"{n}.label = '{step.label}'")
        tests += [_test(p, n) for p in step.preds]
        for j, nested in enumerate(step.nested):
            a, b, _ = path_sql(nested, "" if nested.absolute else n, f"{n}x{j}_")
            own = f" AND {n}x{j}_1.msg_id = {n}.msg_id" if nested.absolute else ""
            tests.append(f"EXISTS (SELECT 1 FROM {a} WHERE {b}{own})")
        before = n
    return ", ".join(tables), " AND ".join(tests) or "true", before


def stream_sql(path: PathExpr, path_id: int) -> str:
    a, b, last = path_sql(path)
    fields = ", ".join(f"s{i}.pre" for i in range(1, len(path.steps) + 1))
    return f"SELECT {last}.msg_id, {path_id}::INT AS path_id, {last}.pre AS last, array_to_string([{fields}], '/') AS fields FROM {a} WHERE {b}"


def subscription_sql(sub: Subscription, query_id: int) -> str:
    a, b, k = path_sql(sub.binding)
    where = []
    for j, w in enumerate(sub.where):
        c, d, _ = path_sql(w, "b", f"w{j}_")
        where.append(f"EXISTS (SELECT 1 FROM {c} WHERE {d})")
    order = "pre"
    if sub.order_by is not None:
        shown = lambda n: f"{n}.attrs['{sub.order_by.emit[5:]}']" if sub.order_by.emit else f"{n}.text"
        if sub.order_by.steps:
            c, d, last = path_sql(PathExpr(sub.order_by.steps), "b", "o")
            order = f"(SELECT min({shown(last)}) FROM {c} WHERE {d}) NULLS LAST, pre"
        else:
            order = f"(SELECT {shown('o')} FROM n o WHERE o.msg_id = b.msg_id AND o.pre = b.pre) NULLS LAST, pre"
    bound = f"""SELECT b.*, row_number() OVER (PARTITION BY msg_id ORDER BY {order}) AS group_no FROM (SELECT DISTINCT {k}.msg_id, {k}.pre, {k}."end" FROM {a} WHERE {b}) b WHERE {" AND ".join(where) or "true"}"""
    lists = []
    for j, r in enumerate(sub.returns, 1):
        if r.emit.startswith("let:"):
            c, d, last = _let_sql(next(x for x in sub.lets if x.name == r.emit[4:]), j)
            r = PathExpr(())
        else:
            c, d, last = path_sql(r, "b", f"r{j}_") if r.steps else ("n r", "r.msg_id = b.msg_id AND r.pre = b.pre", "r")
        value = {"": "NULL", "text": f"{last}.text", "position": f"{last}.pos"}.get(r.emit, f"{last}.attrs['{r.emit[5:]}']")
        items = f"SELECT DISTINCT b.msg_id, b.pre AS bound, {last}.pre AS node, CAST({value} AS VARCHAR) AS item_value FROM bound b, {c} WHERE {d}"
        lists.append(f"""SELECT bound.msg_id, {query_id}::BIGINT AS query_id, group_no::INT AS group_no, bound.pre::INT AS bound_pre, {j}::INT AS list_no,
  CASE WHEN node IS NOT NULL THEN row_number() OVER (PARTITION BY bound.msg_id, bound.pre ORDER BY node) END::INT AS item_no, node::INT AS node_pre, item_value
  FROM bound LEFT JOIN ({items}) i ON i.msg_id = bound.msg_id AND i.bound = bound.pre""")
    return f"(WITH bound AS MATERIALIZED ({bound}) {' UNION ALL '.join(lists)})"


def _let_sql(let: Let, j: int) -> tuple[str, str, str]:
    """FROM list, conditions and alias of the nodes of a let."""
    a, b, node = path_sql(let.path, "", f"l{j}_")
    c, d, value = path_sql(let.value, "b", f"v{j}_") if let.value.steps else (f"n v{j}", f"v{j}.msg_id = b.msg_id AND v{j}.pre = b.pre", f"v{j}")
    e, f, key = path_sql(let.key, node, f"k{j}_") if let.key else ("", "", node)
    more = (f", {e}", f" AND {f}") if e else ("", "")
    return f"{a}, {c}{more[0]}", f"{node}.msg_id = b.msg_id AND {b} AND {d}{more[1]} AND {key}.text = {value}.text", node


def nodes_sql(spec: TreeSpec | str) -> str:
    """Common table expressions for n, the nodes; a string is taken for them as it is."""
    return spec if isinstance(spec, str) else duckdb_nodes(spec)


def extracts_sql(spec: TreeSpec | str, subs: dict[int, Subscription]) -> str:
    body = "\nUNION ALL ".join(f"SELECT * FROM {subscription_sql(s, q)}" for q, s in sorted(subs.items()))
    return f"WITH {nodes_sql(spec)}\n{body}"


def many_extracts(subs: dict[int, Subscription], prefix: str = "") -> str:
    """Common table expression {prefix}x, the flat extracts of any number of generated subscriptions: a stream for each
    different path, then all queries at once, as rows of tables. The tests must stand on the last step of where paths."""
    paths: dict[PathExpr, int] = {}
    kinds: set[str] = set()
    q_rows, w_rows, r_rows = [], [], []
    for q, s in sorted(subs.items()):
        k = len(s.binding)
        own = lambda p: paths.setdefault(p.bare(), len(paths) + 1)
        kinds |= {p.kind for w in s.where for _, p in w.preds()}
        if s.binding.preds() or len(kinds) > 1 or "attr" in kinds or any(i != len(w) for w in s.where for i, _ in w.preds()):
            raise ValueError("only generated subscriptions can be checked at once")
        q_rows.append(f"({q}, {own(s.binding)}, {k}, {len(s.where)})")
        w_rows += [f"({q}, {n}, {own(extend(s.binding.bare(), w))}, {k}, '{p.op}', {float(p.value)!r})" for n, w in enumerate(s.where) for _, p in w.preds()]
        r_rows += [f"({q}, {n}, {own(extend(s.binding.bare(), r))}, {k})" for n, r in enumerate(s.returns, 1)]
    streams = []
    for path, i in paths.items():
        a, b, last = path_sql(path)
        streams.append(f"SELECT {i} AS path, {last}.msg_id, [{', '.join(f's{j}.pre' for j in range(1, len(path) + 1))}] AS f, TRY_CAST({last}.{'pos' if kinds == {'position'} else 'text'} AS DOUBLE) AS t FROM {a} WHERE {b}")
    p = prefix
    return f"""{p}q(query_id, path, k, n_where) AS (VALUES {', '.join(q_rows)}), {p}w(query_id, ord, path, k, op, c) AS (VALUES {', '.join(w_rows)}), {p}r(query_id, list_no, path, k) AS (VALUES {', '.join(r_rows)}),
{p}s AS MATERIALIZED ({' UNION ALL '.join(streams)}),
{p}h AS (SELECT query_id, msg_id, bound, count(*) AS n FROM (SELECT DISTINCT w.query_id, w.ord, s.msg_id, s.f[w.k] AS bound FROM {p}s s JOIN {p}w w ON s.path = w.path
  WHERE CASE op WHEN '=' THEN t = c WHEN '<' THEN t < c WHEN '<=' THEN t <= c WHEN '>' THEN t > c WHEN '>=' THEN t >= c ELSE t <> c END) GROUP BY query_id, msg_id, bound),
{p}b AS MATERIALIZED (SELECT query_id, msg_id, bound, row_number() OVER (PARTITION BY query_id, msg_id ORDER BY bound) AS group_no FROM (
  SELECT DISTINCT q.query_id, s.msg_id, s.f[q.k] AS bound FROM {p}s s JOIN {p}q q ON s.path = q.path LEFT JOIN {p}h h ON h.query_id = q.query_id AND h.msg_id = s.msg_id AND h.bound = s.f[q.k] WHERE coalesce(h.n, 0) = q.n_where)),
{p}i AS (SELECT DISTINCT s.path, r.k, s.msg_id, s.f[r.k] AS bound, s.f[len(s.f)] AS node FROM {p}s s JOIN (SELECT DISTINCT path, k FROM {p}r) r ON s.path = r.path),
{p}x AS MATERIALIZED (SELECT b.msg_id, b.query_id::BIGINT AS query_id, b.group_no::INT AS group_no, b.bound::INT AS bound_pre, r.list_no::INT AS list_no,
  CASE WHEN node IS NOT NULL THEN row_number() OVER (PARTITION BY b.query_id, b.msg_id, b.bound, r.list_no ORDER BY node) END::INT AS item_no, node::INT AS node_pre, NULL::VARCHAR AS item_value
  FROM {p}b b JOIN {p}r r ON r.query_id = b.query_id LEFT JOIN {p}i i ON i.path = r.path AND i.k = r.k AND i.msg_id = b.msg_id AND i.bound = b.bound)"""


def digest_sql(spec: TreeSpec | str, subs: dict[int, Subscription]) -> str:
    """One row for each message and query, with its whole extract as text (results.to_text)."""
    part = "concat_ws(':', group_no, bound_pre, list_no, coalesce(item_no, 0), coalesce(node_pre, 0))"
    return f"WITH {nodes_sql(spec)}, {many_extracts(subs)} SELECT msg_id, query_id, string_agg({part}, ',' ORDER BY group_no, list_no, item_no) AS extract FROM x GROUP BY msg_id, query_id"
