"""The same computations as DuckDB SQL. Random parameters are written out as literals; Hadamard products are multiplied out from
the closed form of the matrix, so that the SQL does not share the transforms it is held against."""

from __future__ import annotations

import numpy as np

from vecbucket.functions import randomness as rnd
from vecbucket.functions.families import code_offsets
from vecbucket.functions.hadamard import hadamard_matrix
from vecbucket.params import LshParams
from vecbucket.sources.workloads import PART_MONTHS, TOP_KEYS, USER_DAYS, USER_HOURS, WORKLOADS

_SERIES = """
  SELECT id, CASE WHEN list_stddev_pop(raw) > 0 THEN list_transform(raw, lambda x: (x - list_avg(raw)) / list_stddev_pop(raw)) ELSE list_transform(raw, lambda x: 0.0::DOUBLE) END AS vec
  FROM (SELECT id, list(coalesce(n, 0)::DOUBLE ORDER BY slot) AS raw
    FROM (SELECT DISTINCT id FROM ({counts}) WHERE slot BETWEEN 0 AND {last}) CROSS JOIN range({length}) r(slot) LEFT JOIN ({counts}) USING (id, slot) GROUP BY id)
"""
USER_DAY = "SELECT user_id AS id, date_diff('day', DATE '2024-01-01', ts::DATE) AS slot, count(*) AS n FROM events WHERE user_id IS NOT NULL AND ts IS NOT NULL GROUP BY ALL"
PART_MONTH = "SELECT l_partkey AS id, (year(l_shipdate) - 1995) * 12 + month(l_shipdate) - 1 AS slot, count(*) AS n FROM lineitem WHERE l_partkey IS NOT NULL AND l_shipdate IS NOT NULL GROUP BY ALL"
USER_HOUR = f"""SELECT user_id AS id, floor((epoch(ts) - epoch(TIMESTAMP '2024-01-01')) / 3600)::BIGINT AS slot, count(*) AS n FROM events WHERE ts IS NOT NULL
  AND user_id IN (SELECT user_id FROM events WHERE ts IS NOT NULL GROUP BY user_id ORDER BY count(*) DESC, user_id LIMIT {TOP_KEYS}) GROUP BY ALL"""
_GRAMS = """
  SELECT id, list(least(coalesce(n, 0), 255)::DOUBLE ORDER BY cell) AS vec
  FROM (SELECT {key} AS id FROM {table} {rows}) CROSS JOIN range({dim}) r(cell)
  LEFT JOIN (SELECT {key} AS id, ('0x' || substr(md5(substr(t, i, {size})), 1, 8))::BIGINT % {dim} AS cell, count(*) AS n
    FROM (SELECT {key}, t, unnest(range(1, length(t) - {size} + 2)) AS i FROM (SELECT {key}, lower(coalesce(text, '')) AS t FROM {table} {rows})) GROUP BY ALL) USING (id, cell)
  GROUP BY id
"""
VECTORS = {
    "image": "SELECT vec_id AS id, list_transform(embedding, lambda x: x::DOUBLE) AS vec FROM embeddings",
    "user_series": _SERIES.format(counts=USER_DAY, last=USER_DAYS - 1, length=USER_DAYS),
    "user_hours": _SERIES.format(counts=USER_HOUR, last=USER_HOURS - 1, length=USER_HOURS),
    "part_series": _SERIES.format(counts=PART_MONTH, last=PART_MONTHS - 1, length=PART_MONTHS),
    "digits": _GRAMS.format(table="documents", key="doc_id", dim=784, size=3, rows=""),
    "proteins": _GRAMS.format(table="documents", key="doc_id", dim=5408, size=4, rows="WHERE doc_id IN (SELECT doc_id FROM labels)"),
}
#: Two tables in one: passages have negative ids and are the queries.
VECTORS["linkage"] = f"SELECT id, vec FROM ({VECTORS['digits']}) UNION ALL SELECT -1 - id, vec FROM ({_GRAMS.format(table='benchmark', key='item_id', dim=784, size=3, rows='')})"
SPLITS = {name: w[3] for name, w in WORKLOADS.items()} | {"proteins": "('0x' || substr(md5(id::VARCHAR), 1, 8))::BIGINT % 100 < 12", "linkage": "id < 0"}
DIST = "sqrt(list_sum(list_transform(list_zip(q.vec, p.vec), lambda z: (z[1] - z[2]) * (z[1] - z[2]))))"


def effective_matrix(params: LshParams) -> np.ndarray:
    """The linear map of a family, one row a code, multiplied out."""
    d, n = params.padded, params.dim
    if params.family in ("dense_gaussian", "sign_dense"):
        return np.concatenate([rnd.dense_gaussian_matrix(params.seed, params.width, n, g) for g in range(params.groups)])
    if params.family == "cauchy":
        return np.concatenate([rnd.cauchy_matrix(params.seed, params.width, n, g) for g in range(params.groups)])
    h = hadamard_matrix(d)
    if params.family.endswith("sparse_hadamard"):
        p = np.concatenate([rnd.sparse_gaussian_matrix(params.seed, params.width, d, params.density, g) for g in range(params.groups)])
        return (p @ (h / np.sqrt(d)) * rnd.random_signs(params.seed, d))[:, :n]
    turns = []
    for t in range(params.turns):
        order = rnd.random_permutation(params.seed, d, t) if params.permute else np.arange(d)
        inner = (h / np.sqrt(d) * rnd.random_signs(params.seed, d, t))[order]
        turns.append(h @ (rnd.gaussian_diagonal(params.seed, d, t)[:, None] * inner))
    chosen = rnd.coordinate_groups(params.seed, params.groups, params.width, d, params.turns, params.reuse).reshape(-1)
    return np.concatenate(turns)[chosen][:, :n]


def literal_list(values) -> str:
    return "[" + ", ".join(repr(float(v)) for v in values) + "]::DOUBLE[]"


def matrix_values(rows: np.ndarray, extra: np.ndarray) -> str:
    return "(VALUES " + ", ".join(f"({i}, {literal_list(r)}, {float(e)!r}::DOUBLE)" for i, (r, e) in enumerate(zip(rows, extra))) + ") AS m(c, row, b)"


def codes_cte(workload: str, params: LshParams, tag: str = "") -> str:
    """CTEs v (id, vec), once, and codes (id, codes)."""
    if params.is_sign:
        code = "CASE WHEN list_dot_product(vec, row) >= 0 THEN 1 ELSE 0 END"
    else:
        code = f"floor((list_dot_product(vec, row) / {params.radius!r}::DOUBLE + b) / {params.w!r}::DOUBLE)::INTEGER"
    head = f"v AS MATERIALIZED ({VECTORS[workload]}), " if not tag else ""
    return f"{head}codes{tag} AS MATERIALIZED (SELECT id, list({code} ORDER BY c) AS codes FROM v CROSS JOIN {matrix_values(effective_matrix(params), code_offsets(params))} GROUP BY id)"


def keys_cte(params: LshParams, tag: str = "", ordered: bool = False) -> str:
    w = params.width
    if params.scheme == "independent":
        return f"keys{tag} AS MATERIALIZED (SELECT id, t::INTEGER AS table_no, array_to_string(codes[t * {w} + 1:t * {w} + {w}], ',') AS bucket_key FROM codes{tag} CROSS JOIN range({params.tables}) r(t))"
    sign = "<>" if ordered else "<"
    return f"""keys{tag} AS MATERIALIZED (SELECT id, (i * {params.m} + j)::INTEGER AS table_no,
      array_to_string(codes[i * {w} + 1:i * {w} + {w}], ',') || ',' || array_to_string(codes[j * {w} + 1:j * {w} + {w}], ',') AS bucket_key
      FROM codes{tag} CROSS JOIN range({params.m}) a(i) CROSS JOIN range({params.m}) b(j) WHERE i {sign} j)"""


def candidates_cte(workload: str, tag: str = "") -> str:
    is_query = SPLITS[workload]
    return f"""cands{tag} AS MATERIALIZED (SELECT DISTINCT q.id AS qid, p.id FROM (SELECT * FROM keys{tag} WHERE {is_query}) q
      JOIN (SELECT * FROM keys{tag} WHERE NOT ({is_query})) p USING (table_no, bucket_key))"""


def truth_cte(workload: str, radius: float) -> str:
    is_query = SPLITS[workload]
    return f"""truth AS MATERIALIZED (SELECT qid, id, dist FROM (SELECT q.id AS qid, p.id, {DIST} AS dist
      FROM (SELECT * FROM v WHERE {is_query}) q CROSS JOIN (SELECT * FROM v WHERE NOT ({is_query})) p) WHERE dist <= {radius!r})"""


def search_cte(workload: str, params: LshParams, radius: float, tag: str = "") -> str:
    """CTEs up to found (qid, id, dist)."""
    measured = f"found{tag} AS MATERIALIZED (SELECT * FROM (SELECT q.id AS qid, p.id, {DIST} AS dist FROM cands{tag} c JOIN v q ON q.id = c.qid JOIN v p ON p.id = c.id) WHERE dist <= {radius!r})"
    return ", ".join([codes_cte(workload, params, tag), keys_cte(params, tag), candidates_cte(workload, tag), measured])
