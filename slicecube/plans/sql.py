"""SQL from a cube's description, for checking the DataFrame side against another engine."""

from __future__ import annotations

import math
from itertools import permutations

from .. import fixtures
from ..cost import MICRO
from ..model import CubeSpec
from ..sources.cubes import CHAT, COARSE, DOCS, EVENTS, FLAGS, PAGES, PSC

REVENUE = "CAST(l_extendedprice AS DECIMAL(12,2)) * (1 - CAST(l_discount AS DECIMAL(4,2)))"
#: Base relations by cube.
BASE = {
    "sales_psc": (PSC, f"SELECT l_partkey, l_suppkey, o_custkey, {REVENUE} AS measure FROM lineitem JOIN orders ON l_orderkey = o_orderkey"),
    "sales_coarse": (COARSE, f"SELECT p_brand, p_type, c_mktsegment, s_nationkey, o_orderpriority, CAST(year(l_shipdate) AS INTEGER) AS ship_year, {REVENUE} AS measure FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN part ON l_partkey = p_partkey JOIN supplier ON l_suppkey = s_suppkey"),
    "sales_flags": (FLAGS, f"SELECT l_returnflag, l_linestatus, o_orderstatus, l_linenumber, {REVENUE} AS measure FROM lineitem JOIN orders ON l_orderkey = o_orderkey"),
    "docs": (DOCS, "SELECT lang, source, CAST(least(n_chars // 1000, 9) AS INTEGER) AS band, quality, n_chars AS measure FROM documents LEFT JOIN labels USING (doc_id)"),
    "events": (EVENTS, "SELECT event_type, user_id, CAST(ts AS DATE) AS day, CAST(json_extract_string(props, '$.k') AS INTEGER) AS k, value AS measure FROM events"),
    "chat": (CHAT, "SELECT role, turn, length(text) AS measure FROM conversations"),
    "pages": (PAGES, r"""SELECT regexp_extract(html, '<html[^>]*lang="([a-z]+)"', 1) AS page_lang, array_to_string(list_slice(string_split(regexp_extract(url, '^[a-z]+://([^/]+)', 1), '.'), -2, -1), '.') AS host, 1 AS measure FROM pages"""),
}
#: Whole-number frequencies by kind.
FREQ = {
    "uniform": "CAST(1 AS BIGINT)", "zipf": f"CAST(floor({MICRO} / pow(query_id + 1, 1)) AS BIGINT)",
    "selective": "CAST(bit_count(CAST(select_mask AS BIGINT)) + 1 AS BIGINT)", "subcube": "CAST(select_mask = 0 AS BIGINT)",
}


def sizes(spec: CubeSpec) -> str:
    """view_mask, rows over a relation base; nulls are values."""
    each = []
    for mask in range(1 << spec.n):
        attrs = ", ".join(spec.attrs(mask))
        each.append(f"SELECT {mask} AS view_mask, count(*) AS rows FROM (SELECT DISTINCT {attrs} FROM base)" if attrs else "SELECT 0 AS view_mask, CAST(1 AS BIGINT) AS rows")
    return " UNION ALL ".join(each)


def structures(spec: CubeSpec, fat: bool = True) -> str:
    """struct_key, view_mask, is_view, and the nested prefixes of the key as a list of masks."""
    rows = []
    for mask in range(1 << spec.n):
        bits = [i for i in range(spec.n) if mask >> i & 1]
        rows.append(f"('V:{spec.label(mask)}', {mask}, true, []::INTEGER[])")
        for n in [len(bits)] if fat else range(1, len(bits) + 1):
            for key in permutations(bits, n):
                if key:
                    prefixes = [sum(1 << i for i in key[: k + 1]) for k in range(len(key))]
                    rows.append(f"('I:{spec.label(mask)}:{spec.joined(list(key))}', {mask}, false, {prefixes}::INTEGER[])")
    return f"SELECT * FROM (VALUES {', '.join(rows)}) t(struct_key, view_mask, is_view, prefix_masks)"


def queries(n: int) -> str:
    digit = lambda i, d: f"CASE WHEN query_id // {3**i} % 3 = {d} THEN {1 << i} ELSE 0 END"
    total = lambda d: " + ".join(digit(i, d) for i in range(n))
    return f"SELECT query_id, {total(1)} AS group_mask, {total(2)} AS select_mask FROM (SELECT unnest(range({3**n})) AS query_id)"


def graph(cube: str | CubeSpec, raw_factor: int, size_sql: str | None = None, raw_sql: str | None = None, freq: str = "uniform") -> str:
    """WITH items: sz, st (with space), q (with default_cost), e (edges). A cube of BASE, or sizes given as SQL."""
    spec, base = (cube, "") if isinstance(cube, CubeSpec) else BASE[cube]
    start = f"base AS ({base}), sz AS ({sizes(spec)})" if size_sql is None else f"sz AS ({size_sql})"
    raw = raw_sql or "(SELECT count(*) FROM base)"
    return f"""{start},
st AS (SELECT s.*, sz.rows AS space FROM ({structures(spec)}) s JOIN sz USING (view_mask)),
q AS (SELECT *, CAST({raw} AS BIGINT) * {raw_factor} * {MICRO} AS default_cost, {FREQ[freq]} AS freq FROM ({queries(spec.n)})),
eu AS (SELECT struct_key, view_mask, query_id, space, coalesce(list_max(list_filter(prefix_masks, lambda p: (p & ~select_mask) = 0)), 0) AS used_mask
  FROM st JOIN q ON ((group_mask | select_mask) & ~view_mask) = 0),
e AS (SELECT struct_key, eu.view_mask, query_id, used_mask, CAST(space * {MICRO} // sz.rows AS BIGINT) AS cost FROM eu JOIN sz ON sz.view_mask = used_mask)"""


#: Sets a stage may take, by the most indexes that join a view at once; loose: an index of a view that is picked already.
def _sets(indexes: int | None) -> str:
    few = "" if indexes is None else f"WHERE bit_count(m) <= {indexes}"
    masks = "[CAST(0 AS BIGINT)]" if indexes == 0 else "range(CAST(1 AS BIGINT) << len(idx))"
    return f"""own AS (SELECT v.view_mask, v.struct_key AS view_key, v.space AS view_space, coalesce(x.idx, []) AS idx
  FROM st v LEFT JOIN (SELECT view_mask, list({{'k': struct_key, 's': space}} ORDER BY struct_key) AS idx FROM st WHERE NOT is_view GROUP BY 1) x USING (view_mask) WHERE v.is_view),
sub AS (SELECT *, list_filter(idx, lambda x, i: (m >> (i - 1)) & 1 = 1) AS took FROM (SELECT *, unnest({masks}) AS m FROM own) {few}),
sets AS (SELECT view_mask, m, list_sort(list_concat([view_key], list_transform(took, lambda x: x.k))) AS keys, CAST(view_space + coalesce(list_sum(list_transform(took, lambda x: x.s)), 0) AS BIGINT) AS space, false AS loose FROM sub
  UNION ALL SELECT view_mask, -1, [struct_key], space, true FROM st WHERE NOT is_view),
setcost AS (SELECT keys, query_id, min(cost) AS cost FROM (SELECT keys, unnest(keys) AS struct_key FROM (SELECT DISTINCT keys FROM sets)) JOIN e USING (struct_key) GROUP BY ALL),
viewkey AS (SELECT view_mask, struct_key AS view_key FROM st WHERE is_view)"""


def _now(run: str) -> str:
    """Each query's cost under the picks of the row of run."""
    return f"""(SELECT q.query_id, q.freq, least(q.default_cost, coalesce(min(e.cost) FILTER (WHERE list_contains({run}.picked, e.struct_key)), q.default_cost)) AS c
            FROM q LEFT JOIN e ON e.query_id = q.query_id GROUP BY q.query_id, q.freq, q.default_cost)"""


_RANK = {"per_space": "CAST(b.benefit AS DOUBLE) / CAST(b.space AS DOUBLE)", "absolute": "CAST(b.benefit AS DOUBLE)"}


def _step(run: str, space: str, score: str = "per_space", order: str = "b.view_mask * 0", only: str = "true", strict: bool = False) -> str:
    """The next row of a greedy run: the best set that only (a condition on s) allows."""
    return f"""SELECT variant, stage + 1, list_concat(picked, n.keys), used + n.space, array_to_string(n.keys, ',')
  FROM {run}, LATERAL (
    SELECT b.keys, b.space FROM (
      SELECT s.keys, s.space, s.view_mask, sum(CASE WHEN now.c > sc.cost THEN (now.c - sc.cost) * now.freq ELSE 0 END) AS benefit
      FROM sets s JOIN viewkey USING (view_mask) JOIN setcost sc ON sc.keys = s.keys JOIN {_now(run)} now ON now.query_id = sc.query_id
      WHERE CASE WHEN s.loose THEN list_contains({run}.picked, view_key) AND NOT list_contains({run}.picked, s.keys[1]) ELSE NOT list_contains({run}.picked, view_key) END
        AND {only} {f"AND s.space <= {space} - {run}.used" if strict else ""}
      GROUP BY ALL) b
    WHERE b.benefit > 0 ORDER BY {_RANK[score]} DESC, b.benefit DESC, b.space, {order}, b.keys LIMIT 1) n
  WHERE used < {space}"""


def _first(seed: str | None, variants: str = "SELECT 0 AS variant") -> str:
    picked = f"['{seed}'], (SELECT space FROM st WHERE struct_key = '{seed}')" if seed else "[]::VARCHAR[], CAST(0 AS BIGINT)"
    return f"SELECT variant, 0, {picked}, '' FROM ({variants})"


_TAUS = """taus AS (SELECT variant, stage, CAST(sum(c * freq) AS BIGINT) AS tau FROM (
    SELECT variant, stage, q.query_id, q.freq, least(q.default_cost, coalesce(min(e.cost) FILTER (WHERE list_contains(picked, e.struct_key)), q.default_cost)) AS c
    FROM run CROSS JOIN q LEFT JOIN e ON e.query_id = q.query_id GROUP BY variant, stage, q.query_id, q.freq, q.default_cost) GROUP BY variant, stage)"""
_LOG = """SELECT CAST(stage AS INTEGER) AS stage, took AS struct_keys, CAST(tau_before - tau AS BIGINT) AS set_benefit, tau AS tau_after, CAST(used AS BIGINT) AS used_space
FROM (SELECT *, lag(tau) OVER (PARTITION BY variant ORDER BY stage) AS tau_before FROM run JOIN taus USING (variant, stage)) WHERE stage > 0"""
_LAST = """SELECT tau, CAST((SELECT sum(default_cost * freq) FROM q) - tau AS BIGINT) AS benefit, CAST(used AS BIGINT) AS used_space, CAST(len(picked) AS INTEGER) AS n_structures,
  CAST((SELECT coalesce(sum(space), 0) FROM st WHERE NOT is_view AND list_contains(picked, struct_key)) AS BIGINT) AS index_space, CAST(stage AS INTEGER) AS stages
FROM run JOIN taus USING (variant, stage) ORDER BY stage DESC LIMIT 1"""
_END = {"log": _LOG, "last": _LAST}


def greedy(graph_sql: str, r: int | None, space: str, seed: str | None = None, order: str = "b.view_mask * 0", score: str = "per_space", only: str = "true", end: str = "log") -> str:
    """r-greedy (no r: whole bundles) as one recursive query: its state is the list of what is picked; candidate sets are
    laid out beforehand. order: an expression on a candidate's view_mask that settles ties before the keys do."""
    return f"""WITH RECURSIVE {graph_sql}, {_sets(None if r is None else r - 1)},
run(variant, stage, picked, used, took) AS ({_first(seed)} UNION ALL {_step('run', space, score, order, only)}),
{_TAUS}
{_END[end]}"""


VIEWS, LOOSE = "NOT s.loose", "s.loose"


def two_step(graph_sql: str, space: str, seed: str | None = None, shares: tuple[int, ...] = (5,), end: str = "log") -> str:
    """Views within their tenths of the space, then indexes within the rest; of several shares the first with the least cost."""
    variants = "SELECT unnest([" + ", ".join(map(str, shares)) + "]) AS variant"
    cap = f"CAST(floor({space} * (variant / 10.0)) AS BIGINT)"
    return f"""WITH RECURSIVE {graph_sql}, {_sets(0)},
one(variant, stage, picked, used, took) AS ({_first(seed, variants)} UNION ALL {_step('one', cap, only=VIEWS, strict=True)}),
between AS (SELECT *, used AS had FROM one QUALIFY row_number() OVER (PARTITION BY variant ORDER BY stage DESC) = 1),
two(variant, stage, picked, used, took, cap) AS (
  SELECT variant, stage, picked, used, took, had + {space} - {cap} FROM between UNION ALL
  SELECT x.*, x2.cap FROM ({_step('two', 'two.cap', only=LOOSE, strict=True)}) x(variant, stage, picked, used, took) JOIN two x2 USING (variant)),
every AS (SELECT variant, stage, picked, used, took FROM one UNION ALL SELECT variant, t.stage, t.picked, t.used, t.took FROM two t JOIN between b USING (variant) WHERE t.stage > b.stage),
run AS (SELECT * FROM every),
{_TAUS},
best AS (SELECT variant FROM taus QUALIFY row_number() OVER (PARTITION BY variant ORDER BY stage DESC) = 1 ORDER BY tau, variant LIMIT 1)
SELECT * FROM ({_END[end].replace('FROM run JOIN taus', 'FROM (SELECT * FROM run SEMI JOIN best USING (variant)) run JOIN taus')})"""


def inner(graph_sql: str, space: str, seed: str | None = None, fill: bool = False, widest: int = 6, end: str = "log") -> str:
    """The inner-level greedy. A view's growth is a path through the sets of its indexes: from each set the index with the
    most benefit for its space leads on. Paths are followed by joins, one for each index of the widest view."""
    score = "CAST(benefit AS DOUBLE) / CAST(space AS DOUBLE)"
    path = ["SELECT *, 0 AS k FROM ben WHERE m = 0 AND NOT loose"]
    grown = f"""WITH now AS {_now('run')},
  ben AS (SELECT s.view_mask, s.m, s.keys, s.space, s.loose, CAST(sum(CASE WHEN now.c > sc.cost THEN (now.c - sc.cost) * now.freq ELSE 0 END) AS BIGINT) AS benefit
    FROM sets s JOIN viewkey USING (view_mask) JOIN setcost sc ON sc.keys = s.keys JOIN now ON now.query_id = sc.query_id
    WHERE CASE WHEN s.loose THEN list_contains(run.picked, view_key) AND NOT list_contains(run.picked, s.keys[1]) ELSE NOT list_contains(run.picked, view_key) END GROUP BY ALL),
  hop AS (SELECT a.view_mask, a.m, arg_max(b.m, ROW(CAST(b.benefit - a.benefit AS DOUBLE) / CAST(b.space - a.space AS DOUBLE), b.benefit - a.benefit, a.space - b.space, -(b.m - a.m))) AS nxt
    FROM ben a JOIN ben b ON a.view_mask = b.view_mask AND NOT a.loose AND NOT b.loose AND a.m & b.m = a.m AND bit_count(b.m) = bit_count(a.m) + 1 WHERE a.space < {space} GROUP BY 1, 2),
  p0 AS ({path[0]})"""
    for k in range(1, widest + 1):
        grown += f", p{k} AS (SELECT b.*, {k} AS k FROM p{k - 1} a JOIN hop h ON h.view_mask = a.view_mask AND h.m = a.m JOIN ben b ON b.view_mask = a.view_mask AND b.m = h.nxt)"
    every = " UNION ALL ".join(f"SELECT * FROM p{k}" for k in range(widest + 1))
    if fill:
        chosen = "SELECT * FROM path QUALIFY row_number() OVER (PARTITION BY view_mask ORDER BY k DESC) = 1"
    else:  # the last set of the path before the first that is no better
        chosen = f"""SELECT * EXCLUDE (worse) FROM (SELECT *, lead(NOT ahead) OVER w AS worse, count(*) FILTER (WHERE NOT ahead) OVER w AS fell FROM (
      SELECT *, coalesce(ROW({score}, benefit, -space) > lag(ROW({score}, benefit, -space)) OVER (PARTITION BY view_mask ORDER BY k), true) AS ahead FROM path) WINDOW w AS (PARTITION BY view_mask ORDER BY k))
      WHERE fell = 0 AND coalesce(worse, true)"""
    grown += f", path AS ({every}) SELECT keys, space, benefit FROM ({chosen}) UNION ALL SELECT keys, space, benefit FROM ben WHERE loose"
    return f"""WITH RECURSIVE {graph_sql}, {_sets(None)},
run(variant, stage, picked, used, took) AS ({_first(seed)} UNION ALL
  SELECT variant, stage + 1, list_concat(picked, n.keys), used + n.space, array_to_string(n.keys, ',')
  FROM run, LATERAL (SELECT b.keys, b.space FROM ({grown}) b WHERE b.benefit > 0 ORDER BY {_RANK['per_space']} DESC, b.benefit DESC, b.space, b.keys LIMIT 1) n WHERE used < {space}),
{_TAUS}
{_END[end]}"""


def optimum(graph_sql: str, space: str) -> str:
    """The least cost of any closed set within the space, over all sets of structures."""
    return f"""WITH {graph_sql},
each AS (SELECT struct_key, view_mask, is_view, space, CAST(row_number() OVER (ORDER BY struct_key) - 1 AS INTEGER) AS bit FROM st),
masks AS (SELECT unnest(range(CAST(1 AS BIGINT) << (SELECT count(*) FROM st))) AS s),
members AS (SELECT s, e.* FROM masks JOIN each e ON (s >> bit) & 1 = 1),
closed AS (SELECT s, sum(space) AS used FROM members GROUP BY s HAVING sum(space) <= {space}
  AND count(*) FILTER (WHERE NOT is_view AND NOT EXISTS (SELECT 1 FROM each v WHERE v.is_view AND v.view_mask = members.view_mask AND (members.s >> v.bit) & 1 = 1)) = 0),
costs AS (SELECT c.s, q.query_id, least(q.default_cost, coalesce(min(e.cost), q.default_cost)) AS c, any_value(q.freq) AS freq
  FROM closed c CROSS JOIN q LEFT JOIN (members m JOIN e USING (struct_key)) ON m.s = c.s AND e.query_id = q.query_id GROUP BY c.s, q.query_id, q.default_cost)
SELECT least(min(tau), (SELECT CAST(sum(default_cost * freq) AS BIGINT) FROM q)) AS tau FROM (SELECT s, CAST(sum(c * freq) AS BIGINT) AS tau FROM costs GROUP BY s)"""


def method(graph_sql: str, name: str, space: str, seed: str | None = None) -> str:
    """The end of a method's run: tau, benefit, used_space, n_structures, index_space, stages."""
    if name == "inner_greedy":
        return inner(graph_sql, space, seed, end="last")
    if name.startswith("two_step"):
        return two_step(graph_sql, space, seed, tuple(range(1, 10)) if name.endswith("sweep") else (5,), end="last")
    if name == "view_greedy":
        return greedy(graph_sql, 1, space, seed, only=VIEWS, end="last")
    return greedy(graph_sql, int(name.split("_")[0]), space, seed, end="last")


def methods(graph_sql: str, names: tuple[str, ...], spaces: dict[str, str], seed: str | None = None) -> str:
    """run, n_structures, average_rows, used_space, index_share, stages of each method and budget."""
    weight = f"(WITH {graph_sql} SELECT sum(freq) FROM q)"
    return " UNION ALL ".join(
        f"""SELECT '{m}@{label}' AS run, n_structures, CAST(tau AS DOUBLE) / CAST({weight} AS DOUBLE) / 1e6 AS average_rows, used_space,
        CASE WHEN used_space > 0 THEN CAST(index_space AS DOUBLE) / CAST(used_space AS DOUBLE) ELSE 0.0 END AS index_share, stages FROM ({method(graph_sql, m, space, seed)})"""
        for m in names for label, space in spaces.items()
    )


def share(part: float) -> str:
    """A share of the space of everything."""
    return f"(SELECT greatest(1, CAST(floor(sum(space) * {part}) AS BIGINT)) FROM st)"


def synthetic(n: int, cards: str, sparsity: float, freq: str) -> str:
    """Graph of a cube that exists by its sizes alone."""
    values, raw = fixtures.synthetic_shape(n, cards, sparsity)
    rows = []
    for mask in range(1 << n):
        cells = math.prod(v for i, v in enumerate(values) if mask >> i & 1)
        size = min(cells, raw) if cells <= 1 else -cells * math.expm1(raw * math.log1p(-1 / cells))
        rows.append(f"({mask}, CAST({max(1, math.floor(size + 0.5))} AS BIGINT))")
    return graph(fixtures.synthetic_spec(n), 1, f"SELECT * FROM (VALUES {', '.join(rows)}) t(view_mask, rows)", str(raw), freq)
