"""SQL for DuckDB that answers the catalogue's queries by other means.

Distances come from one of three: a recursive table with a column per automaton state and a
matrix of insertion gaps (no relaxation rounds); a collapse of all digits and one plain edit
distance; or all words of a small language.
"""

from __future__ import annotations

from .functions.automaton import INFINITE, Automaton, enumerate_language

M = 2147483647


def quoted(text: str) -> str:
    return "'" + text.replace("'", "''") + "'"


def draw(key: str, place: str, seed: int) -> str:
    return f"(((({key} % {M}) * 48271 + ({place}) * 16807 + {seed}) % {M}) * 48271 + 12345) % {M}"


def corrupted(source: str, mu: float, types: str, alphabet: str, seed: int = 1) -> str:
    """source gives (id, s_o); adds s_e."""
    n, a = len(alphabet), quoted(alphabet)
    own = "substr(s_o, p + 1, 1)"
    pick, kind = draw("id", "p", seed + 2), f"substr('{types}', ({draw('id', 'p', seed + 1)}) % {len(types)} + 1, 1)"
    at = f"instr({a}, {own})"
    other = f"substr({a}, (CASE WHEN {at} > 0 AND {own} <> '' THEN ({at} + ({pick}) % {n - 1}) % {n} ELSE ({pick}) % {n} END) + 1, 1)"
    letter = f"substr({a}, ({pick}) % {n} + 1, 1)"
    changed = f"CASE WHEN {kind} = 'R' THEN {letter} || {own} WHEN p = length(s_o) THEN {own} WHEN {kind} = 'L' THEN '' ELSE {other} END"
    return f"SELECT id, s_o, array_to_string(list_transform(range(0, length(s_o) + 1), lambda p: CASE WHEN ({draw('id', 'p', seed)}) % 10000 < {int(round(mu * 10000))} THEN {changed} ELSE {own} END), '') AS s_e FROM ({source})"


def corrupted_values(source: str, col: str, mu: float, unknown: str = "?#", seed: int = 11) -> str:
    """source gives id and col; adds value_e."""
    place = f"({draw('id', '1', seed + 1)}) % greatest(length({col}), 1)"
    return f"SELECT *, CASE WHEN ({draw('id', '0', seed)}) % 10000 < {int(round(mu * 10000))} THEN substr({col}, 1, {place}) || {quoted(unknown)} || substr({col}, {place} + 2) ELSE {col} END AS value_e FROM ({source})"


def distances(source: str, a: Automaton, col: str = "s_e") -> str:
    """source gives id and col; (id, cost) by one recursive column per state."""
    ends = f"least({', '.join(f'c{f}' for f in a.finals)})"
    return f"{_walked(source, a, col)} SELECT id, CAST({ends} AS INTEGER) AS cost FROM walk WHERE i = length(s)"


def matrix(source: str, a: Automaton, col: str) -> str:
    """source gives id and col; (text, i, edge, cost): each edge is a state of its own, after those of the edges that lead to it."""
    lines = tuple((0, k) for k, (p, _) in enumerate(a.edges, 1) if p == 0) + tuple((j, k) for j, (_, q) in enumerate(a.edges, 1) for k, (p, _) in enumerate(a.edges, 1) if p == q)
    by_edge = Automaton((None, *(a.symbols[q] for _, q in a.edges)), lines, tuple(k for k, (_, q) in enumerate(a.edges, 1) if q in a.finals), a.regex)
    costs = " UNION ALL ".join(f"SELECT s AS text, CAST(i AS INTEGER) AS i, {k - 1} AS edge, CAST(c{k} AS INTEGER) AS cost FROM walk" for k in range(by_edge.states))
    return f"{_walked(source, by_edge, col)} {costs}"


def _walked(source: str, a: Automaton, col: str) -> str:
    q = a.states
    steps = ["c0 + 1"]
    for s in range(1, q):
        own = a.symbols[s].accepts
        miss = "0" if own is None else f"(CASE WHEN x IN ({', '.join(map(quoted, sorted(own)))}) THEN 0 ELSE 1 END)"
        steps.append(f"least({', '.join(f'c{p} + {miss}' for p in a.preds[s])}, c{s} + 1)")
    closed = ["b0"] + [f"least({', '.join(f'b{p} + {a.gap[p][s]}' for p in range(q) if a.gap[p][s] < INFINITE)})" for s in range(1, q)]
    names = ", ".join(f"c{s}" for s in range(q))
    first = ", ".join(f"{d} AS c{s}" for s, d in enumerate(a.depth))
    base = ", ".join(f"{e} AS b{s}" for s, e in enumerate(steps))
    after = ", ".join(f"{e} AS c{s}" for s, e in enumerate(closed))
    return f"""WITH RECURSIVE src AS ({source}), walk AS (
      SELECT id, {col} AS s, 0 AS i, {first} FROM src
      UNION ALL
      SELECT id, s, i, {after} FROM (SELECT id, s, i + 1 AS i, {base} FROM (SELECT *, substr(s, i + 1, 1) AS x FROM walk WHERE i < length(s)))
    )"""


def collapsed(source: str, template: str, col: str = "s_e") -> str:
    """(id, cost) for a pattern of literals and digits: with every digit a 9 it is one word."""
    return f"SELECT id, CAST(levenshtein(regexp_replace({col}, '[0-9]', '9', 'g'), {quoted(template)}) AS INTEGER) AS cost FROM ({source})"


def by_words(source: str, a: Automaton, longest: int, col: str = "s_e") -> str:
    words = ", ".join(f"({quoted(w)})" for w in enumerate_language(a, longest))
    return f"SELECT id, CAST(min(levenshtein({col}, w)) AS INTEGER) AS cost FROM ({source}) CROSS JOIN (VALUES {words}) AS words(w) GROUP BY id"


URLS = "SELECT page_id AS id, url AS s_o FROM pages"
CUSTOMERS = "SELECT c_custkey AS id, c_name AS s_o FROM customer"
SUPPLIERS = "SELECT s_suppkey AS id, s_name AS s_o FROM supplier"
DATES = "SELECT o_orderkey AS id, strftime(o_orderdate, '%Y-%m-%d') AS s_o FROM orders"
PROPS = "SELECT event_id AS id, props AS s_o FROM events"
ROLES = "SELECT conv_id AS id, string_agg(substr(role, 1, 1), '' ORDER BY turn) AS s_o FROM conversations GROUP BY conv_id"
SESSIONS = "SELECT user_id * 100 + dayofmonth(ts) AS id, string_agg(CASE WHEN event_type = 'error' THEN 'e' ELSE substr(event_type, 1, 1) END, '' ORDER BY ts, event_id) AS s_o FROM events GROUP BY user_id, CAST(ts AS DATE), dayofmonth(ts)"
SHIPMENTS = "SELECT o_orderkey AS id, 'APSYDTZ[' || repeat('O:V;', CAST(n AS INTEGER)) || ']' AS s_o FROM orders JOIN (SELECT l_orderkey, count(*) AS n FROM lineitem GROUP BY 1) ON o_orderkey = l_orderkey"
CATALOGUE = "SELECT l_orderkey AS id, 'K::NY::' || repeat('T/', CAST(count(DISTINCT p_type) AS INTEGER)) AS s_o FROM lineitem JOIN part ON l_partkey = p_partkey GROUP BY l_orderkey"
GEO = "SELECT c_custkey AS id, c_mktsegment AS segment, n_name AS nation, r_name AS region FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey"
ROUTES = """SELECT o_orderkey AS id, CAST(o_orderkey AS VARCHAR) AS k, c_mktsegment AS m, list(struct_pack(n := n_name, r := r_name) ORDER BY l_suppkey, n_name, r_name) AS o
    FROM orders JOIN lineitem ON o_orderkey = l_orderkey JOIN customer ON o_custkey = c_custkey JOIN supplier ON l_suppkey = s_suppkey JOIN nation ON s_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY o_orderkey, c_mktsegment"""
