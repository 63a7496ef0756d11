"""SQL for DuckDB that the queries are held against: collections by closed-form numbers, and joins written out plainly."""

from __future__ import annotations

from arbordex.plans.pattern import Flat, Node, flatten
from arbordex.sources.publish import CALL_LINE, CALL_LINE_WIDTH, HEADER, LINE_WIDTH, ORDER_HEADER, ORDER_LINE, SIBLINGS

_TEXT = {
    "o_day": "strftime(o_orderdate, '%Y-%m-%d')", "o_price": "floor(o_totalprice)::BIGINT::VARCHAR", "l_qty": "floor(l_quantity)::BIGINT::VARCHAR", "l_day": "strftime(l_shipdate, '%Y-%m-%d')",
}


def _struct(label, a, b, lev, text) -> str:
    value = "NULL" if text is None else _TEXT.get(text, text)
    return f"{{'start_tag': ({a})::INT, 'end_tag': ({b})::INT, 'lev': {lev}, 'label': '{label}', 'text': ({value})::VARCHAR}}"


def order_tree(name: str = "c1", calls: bool = False) -> str:
    """CTEs that end in ``name``: p, d, start_tag, end_tag, lev, label, text.

    Materialised: where DuckDB inlines the unnested structs it breaks off at times (a dictionary that is lost on the way).
    """
    line, width = (CALL_LINE, CALL_LINE_WIDTH) if calls else (ORDER_LINE, LINE_WIDTH)
    head = [_struct("order", "1", f"{HEADER} + {width} * n", 1, None)] + [_struct(label, a, b, lev, text) for label, a, b, lev, text in ORDER_HEADER]
    rows = [_struct(label, f"s + {a}", f"s + {b}", lev, text) for label, a, b, lev, text in line]
    return f"""{name}_n AS (SELECT l_orderkey, count(*) AS n FROM lineitem GROUP BY 1),
{name}_h AS (SELECT c_nationkey AS p, o_orderkey AS d, unnest([{', '.join(head)}]) AS e
  FROM (SELECT *, coalesce(n, 0) AS nn FROM orders JOIN customer ON o_custkey = c_custkey LEFT JOIN {name}_n ON l_orderkey = o_orderkey)),
{name}_k AS (SELECT *, {HEADER} + {width} * (row_number() OVER (PARTITION BY l_orderkey ORDER BY {', '.join(SIBLINGS)}) - 1) AS s FROM lineitem),
{name}_l AS (SELECT c_nationkey AS p, o_orderkey AS d, unnest([{', '.join(rows)}]) AS e FROM {name}_k JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey
  {'' if calls else 'JOIN part ON l_partkey = p_partkey JOIN supplier ON l_suppkey = s_suppkey JOIN nation ON s_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey'}),
{name} AS MATERIALIZED (SELECT p, d, e.start_tag, e.end_tag, e.lev, e.label, e.text FROM {name}_h UNION ALL SELECT p, d, e.start_tag, e.end_tag, e.lev, e.label, e.text FROM {name}_l)""".replace(f"{width} * n'", f"{width} * nn'").replace(f"+ {width} * n)", f"+ {width} * nn)")


def text_tree(name: str = "c3") -> str:
    return f"""{name}_d AS (SELECT regexp_extract(source, '(\\d+)$', 1)::INT AS p, doc_id AS d, lang, source, string_split(text, chr(10)) AS lines FROM documents),
{name}_w AS (SELECT *, list_transform(lines, lambda x: 2 + 2 * len(string_split(x, '. '))) AS w FROM {name}_d),
{name}_l AS (SELECT p, d, lang, unnest(lines) AS line, generate_subscripts(lines, 1) AS i, w FROM {name}_w),
{name}_s AS (SELECT *, 6 + coalesce(list_sum(w[:i - 1]), 0)::INT AS s, string_split(line, '. ') AS sents FROM {name}_l),
{name}_t AS (SELECT p, d, lang, s, unnest(sents) AS sent, generate_subscripts(sents, 1) AS k FROM {name}_s),
{name} AS (
  SELECT p, d, 1 AS start_tag, (6 + list_sum(w))::INT AS end_tag, 1 AS lev, 'doc' AS label, NULL::VARCHAR AS text, lang AS doc_type FROM {name}_w
  UNION ALL SELECT p, d, 2, 3, 2, 'lang', lang, lang FROM {name}_w UNION ALL SELECT p, d, 4, 5, 2, 'source', source, lang FROM {name}_w
  UNION ALL SELECT p, d, s, (s + 1 + 2 * len(sents))::INT, 2, 'line', NULL, lang FROM {name}_s
  UNION ALL SELECT p, d, (s + 1 + 2 * (k - 1))::INT, (s + 2 + 2 * (k - 1))::INT, 3, 'sent', sent, lang FROM {name}_t)"""


def dialog_tree(name: str = "c4") -> str:
    return f"""{name}_d AS (SELECT (conv_id % 8)::INT AS p, conv_id AS d, turn, role, string_split(text, chr(10)) AS lines FROM conversations),
{name}_s AS (SELECT *, 4 + 2 * len(lines) AS w, (2 + coalesce(sum(4 + 2 * len(lines)) OVER (PARTITION BY d ORDER BY turn ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0))::INT AS s FROM {name}_d),
{name}_l AS (SELECT p, d, s, unnest(lines) AS line, generate_subscripts(lines, 1) AS i FROM {name}_s),
{name} AS (
  SELECT p, d, 1 AS start_tag, (2 + sum(w))::INT AS end_tag, 1 AS lev, 'conv' AS label, NULL::VARCHAR AS text FROM {name}_s GROUP BY p, d
  UNION ALL SELECT p, d, s, (s + w - 1)::INT, 2, 'turn', NULL FROM {name}_s UNION ALL SELECT p, d, s + 1, s + 2, 3, 'role', role FROM {name}_s
  UNION ALL SELECT p, d, (s + 1 + 2 * i)::INT, (s + 2 + 2 * i)::INT, 3, 'line', line FROM {name}_l)"""


def geo_tree(name: str = "c6") -> str:
    before = "ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING"
    return f"""{name}_c AS (SELECT c_custkey, c_nationkey, c_name, c_mktsegment, 6 + 6 * count(o_orderkey) AS w FROM customer LEFT JOIN orders ON o_custkey = c_custkey GROUP BY ALL),
{name}_o AS (SELECT *, coalesce(sum(w) OVER (PARTITION BY c_nationkey ORDER BY c_custkey {before}), 0) AS off FROM {name}_c),
{name}_n AS (SELECT n_nationkey, n_regionkey, n_name, 4 + coalesce(sum(w), 0) AS nw FROM nation LEFT JOIN {name}_c ON c_nationkey = n_nationkey GROUP BY ALL),
{name}_m AS (SELECT *, 4 + coalesce(sum(nw) OVER (PARTITION BY n_regionkey ORDER BY n_nationkey {before}), 0) AS ns FROM {name}_n),
{name}_k AS (SELECT *, ns + 3 + off AS s FROM {name}_o JOIN {name}_m ON c_nationkey = n_nationkey),
{name}_x AS (SELECT n_regionkey, s + 5 + 6 * (row_number() OVER (PARTITION BY o_custkey ORDER BY o_orderkey) - 1) AS t, o_orderstatus, o_totalprice FROM orders JOIN {name}_k ON o_custkey = c_custkey),
{name}_r AS (
  SELECT r_regionkey AS d, 1 AS start_tag, 4 + coalesce(sum(nw), 0) AS end_tag, 1 AS lev, 'region' AS label, NULL::VARCHAR AS text FROM region LEFT JOIN {name}_n ON n_regionkey = r_regionkey GROUP BY r_regionkey
  UNION ALL SELECT r_regionkey, 2, 3, 2, 'rname', r_name FROM region
  UNION ALL SELECT n_regionkey, ns, ns + nw - 1, 2, 'nation', NULL FROM {name}_m UNION ALL SELECT n_regionkey, ns + 1, ns + 2, 3, 'nname', n_name FROM {name}_m
  UNION ALL SELECT n_regionkey, s, s + w - 1, 3, 'customer', NULL FROM {name}_k UNION ALL SELECT n_regionkey, s + 1, s + 2, 4, 'cname', c_name FROM {name}_k UNION ALL SELECT n_regionkey, s + 3, s + 4, 4, 'segment', c_mktsegment FROM {name}_k
  UNION ALL SELECT n_regionkey, t, t + 5, 4, 'order', NULL FROM {name}_x UNION ALL SELECT n_regionkey, t + 1, t + 2, 5, 'status', o_orderstatus FROM {name}_x
  UNION ALL SELECT n_regionkey, t + 3, t + 4, 5, 'totalprice', floor(o_totalprice)::BIGINT::VARCHAR FROM {name}_x),
{name} AS (SELECT 0 AS p, d::BIGINT AS d, start_tag::INT AS start_tag, end_tag::INT AS end_tag, lev, label, text FROM {name}_r)"""


def event_feed(name: str = "c5") -> str:
    fields = ", ".join(_struct(label, a, a + 1, 2, text) for label, a, text in (("etype", 2, "event_type"), ("user", 4, "user_id"), ("value", 6, "floor(value)::BIGINT"), ("k", 8, "json_extract_string(props, '$.k')")))
    return f"""{name}_e AS (SELECT (user_id % 16)::INT AS p, event_id AS d, event_type AS doc_type, unnest([{_struct('event', 1, 10, 1, None)}, {fields}]) AS e FROM events),
{name} AS (SELECT p, d, e.start_tag, e.end_tag, e.lev, e.label, e.text, doc_type FROM {name}_e)"""


def words(source: str, name: str) -> str:
    """Word postings of a collection."""
    return f"{name} AS (SELECT p, d, start_tag, end_tag, lev, unnest(list_distinct(regexp_extract_all(lower(text), '[\\p{{L}}\\p{{N}}]+'))) AS term FROM {source} WHERE text IS NOT NULL)"


def _edge(axis: str, up: str, down: str) -> str:
    same = f"{up}.p = {down}.p AND {up}.d = {down}.d"
    if axis == "self":
        return f"{same} AND {up}.start_tag = {down}.start_tag"
    low = "<=" if axis == "or_self" else "<"
    edge = f"{same} AND {up}.start_tag {low} {down}.start_tag AND {down}.start_tag < {up}.end_tag"
    return edge + (f" AND {up}.lev + 1 = {down}.lev" if axis == "child" else "")


def twig(pattern: Node | list[Flat], labels: str = "c1", words_cte: str = "w1", keep: list[int] | None = None) -> str:
    """A select of ``p, d, s0 ..`` over the pattern's label nodes, joined edge by edge."""
    nodes = pattern if isinstance(pattern, list) else flatten(pattern)
    keep = [f.n for f in nodes if f.kind == "L"] if keep is None else keep
    joins, where = [], []
    for f in nodes:
        source = labels if f.kind == "L" else words_cte
        joins.append(f"{source} n{f.n}" if f.parent is None else f"JOIN {source} n{f.n} ON {_edge(f.axis, f'n{f.parent}', f'n{f.n}')}")
        if f.term != "*":
            where.append(f"n{f.n}.{'label' if f.kind == 'L' else 'term'} = '{f.term}'")
        if f.value is not None:
            where.append(f"n{f.n}.text = '{f.value}'")
    starts = ", ".join(f"n{n}.start_tag AS s{k}" for k, n in enumerate(keep))
    return f"SELECT DISTINCT n0.p AS p, n0.d AS d{', ' + starts if starts else ''} FROM {' '.join(joins)} WHERE {' AND '.join(where) or 'true'}"


#: Functions of the portable hash and the dyadic pieces, as SQL text.
M, A = 2147483647, (1000003, 69621, 8191, 131071, 48271)


def hash1(p: str, d: str, lvl: str, idx: str, trace: str) -> str:
    h = f"(({p})::BIGINT * {A[0]} + 7) % {M}"
    h = f"(({h}) * {A[0]} + ({d})::BIGINT % {M}) % {M}"
    h = f"(({h}) * {A[2]} + ({lvl}) * 64 + ({trace})) % {M}"
    return f"((({h}) * {A[3]} + ({idx}) % {M}) % {M})"


def cover(source: str, name: str, l: int, columns: str = "p, d, start_tag, end_tag, lev") -> str:
    """``name``: the columns and ``lvl, idx`` of every cover piece, by looking at all levels."""
    return f"""{name}_j AS (SELECT {columns}, j AS lvl, ((start_tag - 1) + (1 << j) - 1) >> j AS lft, end_tag >> j AS rgt FROM {source}, range(0, {l + 1}) r(j)),
{name} AS (SELECT {columns}, lvl, lft AS idx FROM {name}_j WHERE lft < rgt AND lft % 2 = 1 AND lvl < {l}
  UNION SELECT {columns}, lvl, unnest(range(lft, rgt)) AS idx FROM {name}_j WHERE lft < rgt AND lvl = {l}
  UNION SELECT {columns}, lvl, rgt - 1 FROM {name}_j WHERE lft < rgt AND rgt % 2 = 1 AND lvl < {l})"""


def _psi(lvl: str, c: int | None) -> str:
    return "1" if not c else f"ceil(1 + ({lvl}) / {float(c)})::INT"


def _filter(keys: str, name: str, fp: float, c: int | None) -> str:
    """From ``keys`` (p, d, lvl, idx): size, and the set of bits."""
    import math

    per_key = -math.log(fp) / math.log(2) ** 2
    return f"""{name}_t AS (SELECT p, d, lvl, idx, unnest(range(1, {_psi('lvl', c)} + 1)) AS trace FROM {keys}),
{name}_m AS (SELECT *, CASE WHEN n = 0 THEN 1 ELSE greatest(1, round_even(n_bits::DOUBLE / n * {math.log(2)}, 0))::INT END AS k FROM
  (SELECT count(*) AS n, coalesce(max(lvl), -1) AS top, greatest(32, ceil(greatest(count(*), 1) * {per_key}))::BIGINT AS n_bits FROM {name}_t)),
{name}_b AS (SELECT DISTINCT (h + i * ((h * {A[4]} + 11) % {M})) % n_bits AS bit FROM (SELECT {hash1('p', 'd', 'lvl', 'idx', 'trace')} AS h, unnest(range(0, k)) AS i, n_bits FROM {name}_t, {name}_m))"""


def anc_filter(a: str, name: str, fp: float, c: int | None, l: int) -> str:
    return f"{cover(a, name + '_c', l)},\n{name}_k AS (SELECT DISTINCT p, d, lvl, idx FROM {name}_c),\n{_filter(name + '_k', name, fp, c)}"


def desc_filter(b: str, name: str, fp: float, l: int) -> str:
    return f"{name}_k AS (SELECT DISTINCT p, d, j AS lvl, (start_tag - 1) >> j AS idx FROM {b}, range(0, {l + 1}) r(j)),\n{_filter(name + '_k', name, fp, None)}"


def _bits_of(rows: str, name: str, key: str) -> str:
    """Of hashed rows (key columns, h) those all of whose bits are set."""
    return f"""(SELECT {key} FROM (SELECT {key}, (h + i * ((h * {A[4]} + 11) % {M})) % n_bits AS bit, k FROM (SELECT *, unnest(range(0, k)) AS i FROM {rows}, {name}_m)) x
  SEMI JOIN {name}_b USING (bit) GROUP BY {key}, k HAVING count(*) = k)"""


def anc_probe(b: str, f: str, name: str, c: int | None, l: int, test: str = "cover") -> str:
    """``name``: rows of b that the ancestor filter f lets pass."""
    sid = "p, d, start_tag, end_tag, lev"
    pieces = cover(b, name + "_p", l) if test == "cover" else f"{name}_p AS (SELECT {sid}, 0 AS lvl, start_tag - 1 AS idx FROM {b})"
    key = f"{sid}, lvl, idx, j, trace"
    return f"""{pieces},
{name}_u AS (SELECT {sid}, lvl, idx, j, unnest(range(1, {_psi('j', c)} + 1)) AS trace FROM (SELECT {sid}, lvl, idx, unnest(range(lvl, top + 1)) AS j FROM {name}_p, {f}_m)),
{name}_h AS (SELECT *, {hash1('p', 'd', 'j', 'idx >> (j - lvl)', 'trace')} AS h FROM {name}_u),
{name}_ok AS (SELECT {sid}, lvl, idx, j FROM {_bits_of(name + '_h', f, key)} GROUP BY ALL HAVING count(*) = {_psi('j', c)}),
{name}_g AS (SELECT DISTINCT {sid}, lvl, idx FROM {name}_ok),
{name} AS (SELECT {sid} FROM {name}_p GROUP BY ALL EXCEPT SELECT {sid} FROM (SELECT {sid}, lvl, idx FROM {name}_p EXCEPT SELECT * FROM {name}_g))"""


def desc_probe(a: str, f: str, name: str, l: int) -> str:
    sid = "p, d, start_tag, end_tag, lev"
    return f"""{cover(a, name + '_p', l)},
{name}_h AS (SELECT *, {hash1('p', 'd', 'lvl', 'idx', '1')} AS h FROM {name}_p),
{name} AS (SELECT DISTINCT {sid} FROM {_bits_of(name + '_h', f, sid + ', lvl, idx')})"""


def filter_bytes(name: str) -> str:
    return f"(SELECT ceil(n_bits / 8.0)::BIGINT + 16 FROM {name}_m)"


def volumes(nodes: list[Flat], lists: dict[int, str], fps: tuple[float, float], c: int, l: int, strategies: dict[str, list[int]]) -> tuple[str, str]:
    """CTEs and a select of ``strategy, component, bytes``; ``strategies`` names the nodes that take part in each."""
    from arbordex.operators.reducers import sub_pattern

    ctes, rows = [], []
    for s, keep in strategies.items():
        part = sub_pattern(nodes, keep)
        now = {n: lists[n] for n in lists}
        anc, desc = ["0"], ["0"]
        kind = s.removeprefix("sub_")
        if kind in ("topdown", "hybrid"):
            for f in part:
                if f.parent is not None:
                    name = f"{s}_a{f.n}"
                    ctes += [anc_filter(now[f.parent], name, fps[0], c, l), anc_probe(now[f.n], name, f"{name}_r", c, l)]
                    now[f.n] = f"{name}_r"
                    anc.append(filter_bytes(name))
        if kind in ("bottomup", "hybrid"):
            for f in reversed(part):
                if f.parent is not None:
                    name = f"{s}_d{f.n}"
                    ctes += [desc_filter(now[f.n], name, fps[1], l), desc_probe(now[f.parent], name, f"{name}_r", l)]
                    now[f.parent] = f"{name}_r"
                    desc.append(filter_bytes(name))
        shipped = " + ".join(f"(SELECT count(*) FROM {now[n]})" for n in now)
        rows += [f"SELECT '{s}' AS strategy, '{component}' AS component, ({value})::BIGINT AS bytes" for component, value in (("anc_filters", " + ".join(anc)), ("desc_filters", " + ".join(desc)), ("postings", f"22 * ({shipped})"))]
    return ",\n".join(ctes), " UNION ALL ".join(rows)
