"""DuckDB SQL for the registered queries: views, and fixpoints by keyed recursion."""

from __future__ import annotations

VERTEX = "(('0x' || substr(md5({0}), 1, 14))::BIGINT * 16 + {1})"
LINE_ORDER = "l_shipdate, l_orderkey, l_linenumber, l_partkey, l_suppkey"
ORDER_LINES = "o_orderdate, o_orderkey, l_linenumber, l_partkey, l_suppkey, l_shipdate"


def _seq(order: str) -> str:
    return f"row_number() OVER (ORDER BY {order}) AS seq"


VIEWS = {
    "activity": f"SELECT {_seq('ts, event_id')}, user_id * 16 + 5 AS src, (props->>'$.k')::BIGINT * 16 + 6 AS dst, ceil(value)::BIGINT + 1 AS weight, ts FROM events",
    "purchase": f"SELECT {_seq(ORDER_LINES)}, o_custkey * 16 + 1 AS src, l_partkey * 16 + 2 AS dst, l_quantity::BIGINT AS weight, o_orderdate AS ts FROM orders JOIN lineitem ON o_orderkey = l_orderkey",
    "supply": f"SELECT {_seq(LINE_ORDER)}, l_suppkey * 16 + 3 AS src, l_partkey * 16 + 2 AS dst, l_quantity::BIGINT AS weight, l_shipdate AS ts FROM lineitem",
    "basket": f"SELECT {_seq(LINE_ORDER)}, l_orderkey * 16 + 4 AS src, l_partkey * 16 + 2 AS dst, 1 + l_linenumber::BIGINT AS weight, l_shipdate AS ts FROM lineitem WHERE l_quantity >= 50",
    "basket2": f"SELECT {_seq(LINE_ORDER)}, l_orderkey * 16 + 4 AS src, l_partkey * 16 + 2 AS dst, 1 + l_linenumber::BIGINT AS weight, l_shipdate AS ts FROM lineitem WHERE l_quantity >= 49",
    "session": f"SELECT {_seq('ts, event_id')}, p AS src, event_id AS dst, 1::BIGINT AS weight, ts FROM (SELECT event_id, ts, lag(event_id) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS p FROM events) WHERE p IS NOT NULL",
    "trade": f"SELECT {_seq(ORDER_LINES)}, s_nationkey::BIGINT AS src, c_nationkey::BIGINT AS dst, l_quantity::BIGINT AS weight, o_orderdate AS ts FROM orders JOIN lineitem ON o_orderkey = l_orderkey JOIN supplier ON l_suppkey = s_suppkey JOIN customer ON o_custkey = c_custkey",
    "links": f"SELECT {_seq('page_id, position')}, page_id * 16 + 7 AS src, {VERTEX.format('href', 8)} AS dst, 1::BIGINT AS weight, NULL::TIMESTAMP AS ts FROM (SELECT page_id, unnest(h) AS href, unnest(range(len(h))) AS position FROM (SELECT page_id, regexp_extract_all(html, 'href=\"([^\"]*)\"', 1) AS h FROM pages))",
    "shared_lines": f"SELECT {_seq('doc_id, n')}, doc_id * 16 + 9 AS src, {VERTEX.format('line', 10)} AS dst, 1::BIGINT AS weight, NULL::TIMESTAMP AS ts FROM (SELECT doc_id, unnest(l) AS line, unnest(range(len(l))) AS n FROM (SELECT doc_id, string_split(text, chr(10)) AS l FROM documents)) WHERE length(line) >= 20",
    "talk": f"SELECT {_seq('conv_id, turn')}, conv_id * 16 + 11 AS src, {VERTEX.format('text', 12)} AS dst, 1::BIGINT AS weight, NULL::TIMESTAMP AS ts FROM conversations",
}

TOGETHER = "SELECT x.l_partkey * 16 + 2 AS src, y.l_partkey * 16 + 2 AS dst FROM lineitem x JOIN lineitem y ON x.l_orderkey = y.l_orderkey AND x.l_linenumber = y.l_linenumber - 1"


def rmat_view(scale: int, factor: int = 16, seed: int = 42) -> str:
    part = "('0x' || substr(md5('{seed}:' || i || ':{k}'), {at}, 4))::BIGINT"
    bits = [part.format(seed=seed, k=n // 8, at=4 * (n % 8) + 1) for n in range(scale)]
    src = " + ".join(f"CASE WHEN {b} >= 49808 THEN {1 << n} ELSE 0 END" for n, b in enumerate(bits))
    dst = " + ".join(f"CASE WHEN ({b} >= 37356 AND {b} < 49808) OR {b} >= 62260 THEN {1 << n} ELSE 0 END" for n, b in enumerate(bits))
    return f"SELECT i + 1 AS seq, ({src})::BIGINT AS src, ({dst})::BIGINT AS dst, ('0x' || substr(md5('w:{seed}:' || i), 1, 4))::BIGINT % 255 + 1 AS weight FROM range({factor << scale}) t(i)"


BFS = ("1", "{r}.x + 1", "min", "<")
SSSP = ("1", "{r}.x + sy.w", "min", "<")
FIRST = ("0", "greatest({r}.x, sy.q)", "min", "<")
LABEL = ("v", "{r}.x", "min", "<")
HASH = ("('0x' || substr(md5(v::VARCHAR), 1, 14))::BIGINT", "{r}.x", "max", ">")


class With:
    """A WITH clause under construction: an edge view, its symmetric pairs, fixpoints, then a SELECT."""

    def __init__(self, view: str, directed: bool = False, where: str = "true", keep: str = "ev"):
        self.parts = [f"ev AS MATERIALIZED ({view})"]
        self.pairs("sy", keep, where, directed)
        self.parts.append("s0 AS (SELECT src AS v FROM ev WHERE seq = 1)")

    def pairs(self, name: str, rows: str = "ev", where: str = "true", directed: bool = False) -> With:
        back = "" if directed else f" UNION ALL SELECT dst, src, weight, seq FROM {rows} WHERE {where}"
        self.parts.append(f"{name} AS MATERIALIZED (SELECT a, b, min(w) AS w, min(q) AS q FROM (SELECT src AS a, dst AS b, weight AS w, seq AS q FROM {rows} WHERE {where}{back}) GROUP BY a, b)")
        return self

    def add(self, name: str, sql: str) -> With:
        self.parts.append(f"{name} AS ({sql})")
        return self

    def fix(self, name: str, rule: tuple[str, str, str, str], source: str | None = "s0", pairs: str = "sy", start: str | None = None) -> With:
        init, along, merge, better = rule
        along = along.format(r=name).replace("sy.", f"{pairs}.")
        seeds = f"SELECT v, {start or init}::BIGINT FROM {source}" if source else f"SELECT v, {init}::BIGINT FROM (SELECT DISTINCT unnest([a, b]) AS v FROM {pairs})"
        self.parts.append(
            f"{name}(v, x) USING KEY (v) AS ({seeds} UNION (SELECT {pairs}.b, {merge}({along}) FROM {name} JOIN {pairs} ON {pairs}.a = {name}.v "
            f"LEFT JOIN recurring.{name} AS o ON o.v = {pairs}.b WHERE o.x IS NULL OR ({along}) {better} o.x GROUP BY {pairs}.b))"
        )
        return self

    def select(self, sql: str) -> str:
        return f"WITH RECURSIVE {', '.join(self.parts)} {sql}"


def fixpoint(view: str, rule: tuple, column: str, source: str | None = "s0", directed: bool = False, where: str = "true") -> str:
    return With(VIEWS.get(view, view), directed, where).fix("r", rule, source).select(f"SELECT v, x AS {column} FROM r")
