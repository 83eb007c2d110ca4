"""DuckDB SQL that computes the same results from the same tables: one pair of CTEs an iteration."""

from __future__ import annotations

from collections.abc import Sequence

from ..functions.metrics import METRICS
from .tasks import TaskGroup

_DAYS = "CAST(date_diff('day', DATE '1995-01-01', CAST({} AS DATE)) AS DOUBLE)"
_LINE = ["CAST(l_quantity AS DOUBLE)", "CAST(l_extendedprice AS DOUBLE)"]
_P6 = [*_LINE, "CAST(l_discount AS DOUBLE)", "CAST(l_tax AS DOUBLE)", _DAYS.format("l_shipdate"), "CAST(l_linenumber AS DOUBLE)"]
_WIDE = "lineitem JOIN orders ON l_orderkey = o_orderkey JOIN part ON l_partkey = p_partkey JOIN customer ON o_custkey = c_custkey JOIN supplier ON l_suppkey = s_suppkey"
CUSTOMERS = """(SELECT c_custkey, c_acctbal, c_mktsegment, c_nationkey, coalesce(n_orders, 0) AS n_orders, coalesce(spend, 0) AS spend,
  coalesce(CAST(cut AS DOUBLE) / n_lines, 0.0) AS discount
  FROM customer LEFT JOIN (SELECT o_custkey, count(*) AS n_orders, sum(CAST(round(o_totalprice) AS BIGINT)) AS spend FROM orders GROUP BY 1) o ON c_custkey = o.o_custkey
  LEFT JOIN (SELECT o_custkey, sum(CAST(round(l_discount * 100) AS BIGINT)) AS cut, count(*) AS n_lines FROM lineitem JOIN orders ON l_orderkey = o_orderkey GROUP BY 1) l
  ON c_custkey = l.o_custkey)"""

VIEWS: dict[str, tuple[str, list[str], list[str]]] = {
    "P2": ("lineitem", _LINE, []),
    "P3": ("lineitem", [*_LINE, _DAYS.format("l_shipdate")], []),
    "P6": ("lineitem", _P6, []),
    "P12": (_WIDE, [*_P6, "o_totalprice", _DAYS.format("o_orderdate"), "CAST(p_size AS DOUBLE)", "p_retailprice", "c_acctbal", "s_acctbal"], []),
    "CU": (CUSTOMERS, ["c_acctbal", "CAST(n_orders AS DOUBLE)", "CAST(spend AS DOUBLE)", "discount"], ["c_custkey"]),
    "EV": (
        "events",
        ["value", "CAST(hour(ts) AS DOUBLE)", "CAST(isodow(ts) - 1 AS DOUBLE)", "CAST(coalesce(CAST(json_extract_string(props, '$.k') AS BIGINT), 0) AS DOUBLE)"],
        ["event_id"],
    ),
    "DOC": (
        "(SELECT doc_id, coalesce(text, '') AS t FROM documents)",
        [
            "CAST(length(t) AS DOUBLE)",
            "CAST(len(regexp_extract_all(t, '[A-Za-z]+')) AS DOUBLE)",
            "CAST(length(t) - length(replace(t, chr(10), '')) + 1 AS DOUBLE)",
            "len(regexp_extract_all(t, '[0-9]')) / greatest(length(t), 1)",
        ],
        ["doc_id"],
    ),
}


class Chain:
    """CTEs of a view's grid points, of seeds and of iterations."""

    def __init__(self, view: str | None = None):
        self.parts: list[str] = []
        if view:
            self.points(*VIEWS[view])

    def add(self, name: str, body: str, kept: bool = False) -> str:
        self.parts.append(f"{name} AS {'MATERIALIZED ' if kept else ''}({body})")
        return name

    def points(self, source: str, columns: Sequence[str], keys: Sequence[str] = ()) -> None:
        d = range(len(columns))
        head = "".join(f"{k}, " for k in keys)
        present = " AND ".join(f"x{j} IS NOT NULL" for j in d)
        self.add("src", f"SELECT {head}{', '.join(f'{c} AS x{j}' for j, c in enumerate(columns))} FROM {source}", True)
        self.add("b", "SELECT " + ", ".join(f"min(x{j}) AS lo{j}, max(x{j}) AS hi{j}" for j in d) + " FROM src")
        grid = ", ".join(f"CAST(floor((CASE WHEN hi{j} > lo{j} THEN (x{j} - lo{j}) / (hi{j} - lo{j}) ELSE 0.0 END) * 1048576.0 + 0.5) AS BIGINT) AS g{j}" for j in d)
        self.add("p", f"SELECT row_number() OVER () AS rid, {head}{grid} FROM src, b WHERE {present}", True)

    def seeds(self, name: str, attributes: Sequence[str], k: int, seed: int) -> str:
        a = ", ".join(attributes)
        key = f"md5(concat_ws('|', {', '.join(f'CAST({x} AS VARCHAR)' for x in attributes)}, '{seed}'))"
        places = ", ".join(f"CAST({x} AS DOUBLE) AS c{j}" for j, x in enumerate(attributes))
        return self.add(
            name, f"SELECT CAST(row_number() OVER (ORDER BY h, {a}) - 1 AS INTEGER) AS cluster, CAST(0 AS BIGINT) AS n, {places} FROM (SELECT {a}, {key} AS h FROM (SELECT DISTINCT {a} FROM p) ORDER BY h, {a} LIMIT {k})", True
        )

    def given(self, name: str, rows: Sequence[Sequence[float]]) -> str:
        lines = ", ".join(f"({i}, 0, {', '.join(f'{float(v)!r}::DOUBLE' for v in row)})" for i, row in enumerate(rows))
        return self.add(name, f"SELECT * FROM (VALUES {lines}) AS t(cluster, n, {', '.join(f'c{j}' for j in range(len(rows[0])))})", True)

    def nearest(self, name: str, centroids: str, attributes: Sequence[str], metric: str = "euclidean") -> str:
        """rid, cluster and rank value of the nearest, and the same of the second nearest."""
        rank = METRICS[metric].sql(attributes, [f"c{j}" for j in range(len(attributes))])
        best = "min({'d': " + rank + ", 'c': cluster})"
        return self.add(name, f"SELECT rid, m.c AS cluster, m.d AS d FROM (SELECT rid, {best} AS m FROM p, {centroids} GROUP BY rid)", True)

    def step(self, name: str, before: str, attributes: Sequence[str], metric: str = "euclidean") -> str:
        near = self.nearest(f"a_{name}", before, attributes, metric)
        sums = ", ".join(f"CAST(sum({a}) AS DOUBLE) AS s{j}" for j, a in enumerate(attributes))
        self.add(f"s_{name}", f"SELECT cluster, count(*) AS n, {sums} FROM p JOIN {near} USING (rid) GROUP BY cluster", True)
        places = ", ".join(f"coalesce(s{j} / s.n, b.c{j}) AS c{j}" for j in range(len(attributes)))
        return self.add(name, f"SELECT b.cluster, coalesce(s.n, 0) AS n, {places} FROM {before} b LEFT JOIN s_{name} s USING (cluster)", True)

    def sql(self, final: str) -> str:
        return "WITH " + ",\n".join(self.parts) + "\n" + final


def model_columns(task: int, attributes: Sequence[str], union: Sequence[str]) -> str:
    value = {a: f"round(c{j} / 1048576.0, 6)" for j, a in enumerate(attributes)}
    places = ", ".join(f"{value.get(a, 'CAST(NULL AS DOUBLE)')} AS c{j}" for j, a in enumerate(union))
    return f"CAST({task} AS INTEGER) AS task, CAST(cluster AS INTEGER) AS cluster, CAST(n AS BIGINT) AS n, {places}"


def run_sql(view: str, group: TaskGroup, iterations: int | dict[str, int]) -> str:
    """Models after so many iterations of each task, by unrolled CTEs."""
    chain, selects = Chain(view), []
    for i, t in enumerate(group.tasks):
        last = chain.seeds(f"t{i}_0", t.attributes, t.k, t.init) if isinstance(t.init, int) else chain.given(f"t{i}_0", t.init)
        for step in range(iterations if isinstance(iterations, int) else iterations[t.name]):
            last = chain.step(f"t{i}_{step + 1}", last, t.attributes, t.metric)
        selects.append(f"SELECT {model_columns(i, t.attributes, group.union_attributes())} FROM {last}")
    return chain.sql(" UNION ALL ".join(selects))
