"""DuckDB SQL for the queries: what recomputing everything from the fact after the batch gives."""

from __future__ import annotations

from tallykeep.functions.augment import stored
from tallykeep.sources.tables import FINGERPRINT, REPLICAS
from tallykeep.spec import AggView, Measure

SALE = """SELECT l_orderkey, l_partkey, l_suppkey, l_linenumber, CAST(l_quantity AS BIGINT) AS qty, CAST(round(l_extendedprice * 100) AS BIGINT) AS cents,
 nullif(CAST(round(l_tax * 10000) AS BIGINT), 0) AS tax_bp, CAST(l_shipdate AS DATE) AS ship_day FROM lineitem"""
PLAIN = f"SELECT *, {FINGERPRINT} AS h FROM (SELECT *, CAST(0 AS BIGINT) AS rep FROM ({SALE}))"
DENSE = f"SELECT *, {FINGERPRINT} AS h FROM (SELECT * REPLACE (1 + (qty + 5 * rep) % 50 AS qty) FROM (SELECT *, UNNEST(range({REPLICAS})) AS rep FROM ({SALE})))"
DIMS = """store AS (SELECT s_suppkey AS l_suppkey, n_name, r_name FROM supplier JOIN nation ON s_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey),
item AS (SELECT p_partkey AS l_partkey, p_brand, p_type, p_size FROM part)"""
#: Dimensions after the changes of the workloads.
NEW_ITEM = "item2 AS (SELECT * REPLACE (CASE WHEN l_partkey % 97 = 0 THEN 'Brand#X' ELSE p_brand END AS p_brand) FROM item)"
NEW_STORE = "store2 AS (SELECT * REPLACE (CASE WHEN l_suppkey % 11 = 0 THEN 'NOWHERE' ELSE n_name END AS n_name, CASE WHEN l_suppkey % 11 = 0 THEN 'NO REGION' ELSE r_name END AS r_name) FROM store)"
INS_UPD = "SELECT * EXCLUDE (h) REPLACE (51 - qty AS qty) FROM fact WHERE h >= 500 AND h < 500 + {k}"
DEL_UPD = "SELECT * EXCLUDE (h) FROM fact WHERE h < {k}"
INS_NEW = "SELECT * EXCLUDE (h) REPLACE (CAST(ship_day + INTERVAL 2600 DAY AS DATE) AS ship_day) FROM fact WHERE h >= 500 AND h < 500 + 2 * {k}"
BOTH = "SELECT * EXCLUDE (h) REPLACE (CAST(ship_day - INTERVAL 1000 DAY AS DATE) AS ship_day) FROM fact WHERE h >= 700 AND h < 750"


def parts(batch: str, k: int) -> tuple[str, str]:
    """(inserted, deleted) rows of a kind of batch."""
    none = "SELECT * EXCLUDE (h) FROM fact WHERE false"
    return {
        "none": (none, none),
        "upd": (INS_UPD.format(k=k), DEL_UPD.format(k=k)),
        "new": (INS_NEW.format(k=k), none),
        "improper": (f"{INS_UPD.format(k=k)} UNION ALL {BOTH}", f"{DEL_UPD.format(k=k)} UNION ALL {BOTH}"),
    }[batch]


def prelude(batch: str = "none", k: int = 10, dense: bool = False, where: str = "true") -> str:
    ins, dele = parts(batch, k)
    gone = f"h < {k}" if batch in ("upd", "improper") else "false"
    kept = INS_UPD.format(k=k) if batch == "improper" else ins  # what is inserted and deleted again leaves nothing
    return f"""WITH fact AS (SELECT * FROM ({DENSE if dense else PLAIN}) WHERE {where}),
{DIMS},
{NEW_ITEM},
{NEW_STORE},
ins AS ({ins}),
dele AS ({dele}),
signed AS (SELECT CAST(1 AS BIGINT) AS sg, * FROM ins UNION ALL SELECT CAST(-1 AS BIGINT) AS sg, * FROM dele),
post AS (SELECT * EXCLUDE (h) FROM fact WHERE NOT ({gone}) UNION ALL {kept})
"""


def floored(a: str, b: str) -> str:
    n, d = f"(CAST({a} AS HUGEINT) * 10000)", f"CAST({b} AS HUGEINT)"
    return f"CASE WHEN {b} <> 0 THEN CAST(({n} - ((({n} % {d}) + {d}) % {d})) // {d} AS BIGINT) END"


def measure(m: Measure) -> str:
    e, f = m.expr, m.second
    made = {
        "count_star": "count(*)",
        "count": f"count({e})",
        "sum": f"CAST(sum({e}) AS BIGINT)",
        "min": f"min({e})",
        "max": f"max({e})",
        "bit_xor": f"bit_xor({e})",
        "count_if": f"count(*) FILTER (WHERE {e})",
        "any": f"bool_or({e})",
        "every": f"bool_and({e})",
        "avg": floored(f"sum({e})", f"count({e})"),
        "var_pop": floored(f"(CAST(count({e}) AS HUGEINT) * sum(({e}) * ({e})) - CAST(sum({e}) AS HUGEINT) * sum({e}))", f"(CAST(count({e}) AS HUGEINT) * count({e}))"),
        # DuckDB's own; the added millionth is less than what lies between values that differ
        "covar_pop": f"CAST(floor(covar_pop({e}, {f}) * 10000 + 0.000001) AS BIGINT)",
    }
    return f"{made[m.fn]} AS {m.alias}"


def source(view: AggView, rows: str, item: str = "item", store: str = "store") -> str:
    names = {"item": f"JOIN {item} AS item USING (l_partkey)", "store": f"JOIN {store} AS store USING (l_suppkey)"}
    return " ".join([f"FROM {rows}", *(names[d] for d in view.dims)]) + (f" WHERE {view.where}" if view.where else "")


def grouped(view: AggView) -> str:
    return f" GROUP BY {', '.join(view.keys)}" if view.keys else ""


def view_sql(view: AggView, rows: str = "post", **dims: str) -> str:
    keys = [f"{view.derived[k]} AS {k}" if k in view.derived else k for k in view.keys]
    return f"SELECT {', '.join([*keys, *map(measure, view.measures)])} {source(view, rows, **dims)}{' GROUP BY ALL' if view.keys else ''}"


def delta_names(view: AggView) -> dict[str, str]:
    """Stored names to those shown in deltas: the alias of the measure that is stored there, or its own."""
    from tallykeep.functions.augment import parts_of

    out = {}
    for c in stored(view):
        out[c.name] = next((m.alias for m in view.measures if parts_of(m) == [(c.kind, c.expr)]), c.name)
    return out


def delta_sql(view: AggView, rows: str = "signed") -> str:
    made = {"count_star": "CAST(sum(sg) AS BIGINT)", "count": "CAST(sum(CASE WHEN {e} IS NULL THEN 0 ELSE sg END) AS BIGINT)", "sum": "CAST(sum(sg * ({e})) AS BIGINT)", "min": "min({e})", "max": "max({e})"}
    names = delta_names(view)
    out = [f"{made[c.kind].format(e=c.expr)} AS d_{names[c.name]}" for c in stored(view)]
    out.append("count(*) FILTER (WHERE sg < 0) AS d_dels")
    out += [f"{c.kind}({c.expr}) FILTER (WHERE sg < 0) AS d_del_{names[c.name]}" for c in stored(view) if c.kind in ("min", "max")]
    return f"SELECT {', '.join([*view.keys, *out])} {source(view, rows)}{grouped(view)}"
