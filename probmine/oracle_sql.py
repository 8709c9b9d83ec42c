"""DuckDB SQL of the workload views and of complete mining results."""

from __future__ import annotations

from .sources.model import EPS
from .sources.workloads import TAB1, TAB3, THRESHOLDS

_KP = "(l_orderkey * 7 + l_partkey * 13 + l_suppkey * 5 + l_linenumber * 3)"
_P16 = f"CAST(1 + {_KP} % 16 AS DOUBLE) / 16"
_LINES = "lineitem JOIN orders ON l_orderkey = o_orderkey"
_PART = "JOIN part ON l_partkey = p_partkey"


def _grouped(tid: str, item: str, p: str, source: str) -> str:
    return f"SELECT CAST({tid} AS BIGINT) AS tid, CAST({item} AS VARCHAR) AS item, max({p}) AS p FROM {source} GROUP BY 1, 2"


def text_view(table: str, tid: str, text: str) -> str:
    return f"""SELECT CAST(tid AS BIGINT) AS tid, item, CAST(least(4, count(*)) AS DOUBLE) / 4 AS p
      FROM (SELECT {tid} AS tid, unnest(regexp_split_to_array(lower({text}), '[^a-zà-ÿ]+')) AS item FROM {table}) WHERE length(item) >= 2 GROUP BY 1, 2"""


VIEWS = {
    "cust_brand": _grouped("o_custkey", "p_brand", _P16, f"{_LINES} {_PART}"),
    "cust_supp": _grouped("o_custkey", "l_suppkey", _P16, _LINES),
    "vec_dim": _grouped("vec_id", "pos", "ceil(16 * least(4 * CAST(v AS DOUBLE), 1)) / 16", "(SELECT vec_id, unnest(embedding) AS v, unnest(range(1, len(embedding) + 1)) AS pos FROM embeddings) WHERE v > 0.0625"),
    "doc_word": text_view("documents", "doc_id", "text"),
    "market_50": _grouped("l_orderkey * 2 // 5", "l_partkey % 50", _P16, "lineitem"),
    "market_1k": _grouped("l_orderkey * 2 // 5", "l_partkey % 1000", _P16, "lineitem"),
    "order_brand": _grouped("l_orderkey", "p_brand", _P16, f"lineitem {_PART}"),
    "user_evt": _grouped("user_id", "event_type || '@' || CAST(hour(ts) // 6 AS VARCHAR)", "CAST(1 + (event_id * 7 + user_id * 3) % 16 AS DOUBLE) / 16", "events"),
    "label_doc": """SELECT CAST(doc_id AS BIGINT) AS tid, item, p FROM (
        SELECT doc_id, unnest([{'item': 'lang=' || lang, 'p': 1.0::DOUBLE}, {'item': CASE WHEN quality = 1 THEN 'quality=1' END, 'p': 0.75::DOUBLE}, {'item': CASE WHEN toxic = 1 THEN 'toxic=1' END, 'p': 0.875::DOUBLE}], recursive := true)
        FROM documents JOIN labels USING (doc_id)) WHERE item IS NOT NULL""",
}
_rows = lambda rows: ", ".join(f"({t}, '{i}', {p}::DOUBLE)" for t, i, p in rows)
VIEWS["tab1"] = f"SELECT CAST(tid AS BIGINT) AS tid, item, p FROM (VALUES {_rows(TAB1)}) v(tid, item, p)"
VIEWS["tab3"] = f"SELECT CAST(tid AS BIGINT) AS tid, item, p FROM (VALUES {_rows((t, i, 1.0) for t, s in TAB3.items() for i in s)}) v(tid, item, p)"

#: Lengths up to which the SQL looks, one above the longest frequent pattern.
LENGTHS = {"cust_brand": 4, "cust_supp": 3, "vec_dim": 3, "doc_word": 6, "market_50": 3, "market_1k": 4, "order_brand": 3, "user_evt": 3, "label_doc": 4}


def with_cells(view: str, where: str = "") -> str:
    """A WITH clause that ends after the cells of a view."""
    return f"WITH cells AS MATERIALIZED (SELECT * FROM ({VIEWS[view]}) {where})"


def least(view: str, relative: float | None = None) -> str:
    """The threshold as a scalar subquery over the CTE cells, less its tolerance."""
    share = THRESHOLDS[view] if relative is None else relative
    m = f"{share!r}::DOUBLE * (SELECT count(DISTINCT tid) FROM cells)"
    return f"({m} - {EPS!r}::DOUBLE * greatest(1, {m}))"


def pattern_ctes(view: str, max_len: int | None = None, relative: float | None = None, source: str = "", upto: int | None = None) -> tuple[str, str]:
    """WITH clause and body for all frequent patterns: each length extends the transactions' frequent patterns by a later item.

    Without max_len the result is complete: lengths below `upto` (or the view's), and an error if that one has any.
    """
    n = max_len or upto or LENGTHS[view]
    m = least(view, relative)
    parts = [source or with_cells(view), f"lim AS MATERIALIZED (SELECT {m} AS m)", "s1 AS MATERIALIZED (SELECT item AS i1, sum(p) AS e FROM cells GROUP BY 1 HAVING sum(p) >= (SELECT m FROM lim))", "t1 AS MATERIALIZED (SELECT tid, item AS i1, p AS q FROM cells WHERE item IN (SELECT i1 FROM s1))"]
    body = ["SELECT i1 AS items_key, CAST(1 AS INTEGER) AS k, e AS expsup FROM s1"]
    for k in range(2, n + 1):
        old = ", ".join(f"i{j}" for j in range(1, k))
        parts.append(f"t{k} AS MATERIALIZED (SELECT t.tid, {', '.join(f't.i{j}' for j in range(1, k))}, c.i1 AS i{k}, t.q * c.q AS q FROM t{k - 1} t JOIN s{k - 1} s USING ({old}) JOIN t1 c ON c.tid = t.tid AND c.i1 > t.i{k - 1})")
        parts.append(f"s{k} AS MATERIALIZED (SELECT {old}, i{k}, sum(q) AS e FROM t{k} GROUP BY ALL HAVING sum(q) >= (SELECT m FROM lim))")
        body.append(f"SELECT concat_ws('|', {old}, i{k}), {k}, e FROM s{k}")
    if not max_len:  # complete results: the longest length must be empty
        body[-1] = f"SELECT CAST(error('patterns are longer than this SQL looks') AS VARCHAR), {n}, e FROM s{n}"
    return ",\n".join(parts), "\nUNION ALL ".join(body)


def patterns(view: str, max_len: int | None = None, relative: float | None = None) -> str:
    return "\n".join(pattern_ctes(view, max_len, relative))


def over_patterns(view: str, select: str, max_len: int | None = None, relative: float | None = None) -> str:
    """SQL over the CTE pat of all patterns."""
    ctes, body = pattern_ctes(view, max_len, relative)
    return f"{ctes}, pat AS MATERIALIZED ({body})\n{select}"
