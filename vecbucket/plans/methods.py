"""Named queries of the methods themselves: codes, keys, indexes, candidates, searches, recall and space."""

from __future__ import annotations

import functools
import math

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from vecbucket.functions import theory
from vecbucket.operators import encode as enc
from vecbucket.operators import index, metrics, pairs, search
from vecbucket.params import LshParams
from vecbucket.plans import duck
from vecbucket.sources.workloads import WORKLOADS, split

#: name: (query, SQL or None)
CATALOG: dict = {}


def add(name: str, query, sql: str | None = None) -> None:
    if name in CATALOG:
        raise ValueError(f"two queries named {name}")
    CATALOG[name] = (query, sql)


def vectors(spark: SparkSession, sf_dir: str, workload: str) -> DataFrame:
    return WORKLOADS[workload][0](spark, sf_dir)


def parts(spark: SparkSession, sf_dir: str, workload: str) -> tuple[DataFrame, DataFrame]:
    return split(spark, sf_dir, workload)


def params_for(workload: str, family: str, **changes) -> LshParams:
    _, dim, radius, _ = WORKLOADS[workload]
    return LshParams(family=family, dim=dim, radius=radius, **({"k": 8, "tables": 6} | changes))


#: The four compared algorithms.
COMPARED = {
    "dense": ("dense_gaussian", {}),
    "sparse_q50": ("sparse_hadamard", {"density": 0.5}),
    "sparse_q25": ("sparse_hadamard", {"density": 0.25}),
    "double": ("double_hadamard", {}),
}


def compared(workload: str, name: str, **changes) -> LshParams:
    family, own = COMPARED[name]
    return params_for(workload, family, **(own | changes))


def joined(codes: str = "codes"):
    return F.array_join(codes, ",").alias("codes")


def _codes(params: LshParams, workload: str):
    return lambda spark, sf_dir: enc.encode(vectors(spark, sf_dir, workload), params).select("id", joined())


CODE_VARIANTS = {
    "dense_codes": params_for("image", "dense_gaussian", tables=4),
    "sparse_codes_q50": params_for("image", "sparse_hadamard", tables=4, density=0.5),
    "sparse_codes_q25": params_for("image", "sparse_hadamard", tables=4, density=0.25),
    "sparse_codes_q100": params_for("image", "sparse_hadamard", tables=4, density=1.0),
    "sparse_codes_theory": params_for("image", "sparse_hadamard", tables=4, density=theory.theoretical_density(64)),
    "double_codes": params_for("image", "double_hadamard", tables=4, rotations=1),
    "double_codes_independent": params_for("image", "double_hadamard", tables=4, rotations=4),
    "double_codes_two_rotations": params_for("image", "double_hadamard", tables=4, rotations=2),
    "double_codes_disjoint": params_for("image", "double_hadamard", tables=4, rotations=1, reuse="disjoint"),
    "double_codes_unpermuted": params_for("image", "double_hadamard", tables=4, rotations=1, permute=False),
    "sign_dense_codes": params_for("image", "sign_dense", tables=4),
    "sign_sparse_codes": params_for("image", "sign_sparse_hadamard", tables=4),
    "sign_double_codes": params_for("image", "sign_double_hadamard", tables=4),
    "cauchy_codes": params_for("image", "cauchy", tables=4),
}
for _name, _p in CODE_VARIANTS.items():
    add(_name, _codes(_p, "image"), f"WITH {duck.codes_cte('image', _p)} SELECT id, array_to_string(codes, ',') AS codes FROM codes")
for _w in ("user_series", "part_series"):
    _p = params_for(_w, "double_hadamard", tables=2)
    add(f"double_codes_{_w}", _codes(_p, _w), f"WITH {duck.codes_cte(_w, _p)} SELECT id, array_to_string(codes, ',') AS codes FROM codes")


def exploded(df: DataFrame, name: str = "value") -> DataFrame:
    """(id, pos, value) with values rounded; adding zero turns a negative zero into zero."""
    return df.select("id", F.posexplode("vec").alias("pos", "x")).select("id", "pos", (F.round("x", 6) + 0.0).alias(name))


def _linear_sql(rows, scale: float = 1.0) -> str:
    import numpy as np

    return f"WITH v AS ({duck.VECTORS['image']}) SELECT id, c::INTEGER AS pos, round(list_dot_product(vec, row) * {scale!r}, 6) + 0.0 AS value FROM v CROSS JOIN {duck.matrix_values(rows, np.zeros(len(rows)))}"


def _precondition_sql() -> str:
    from vecbucket.functions.hadamard import hadamard_matrix
    from vecbucket.functions.randomness import random_signs

    return _linear_sql(hadamard_matrix(64) / 8 * random_signs(7, 64))


add("precondition_embeddings", lambda spark, sf_dir: exploded(enc.precondition(vectors(spark, sf_dir, "image"), 64, 7)), _precondition_sql())
_REDUCE = LshParams(family="sparse_hadamard", dim=64, k=16, tables=1, density=0.25, seed=7)
add("reduce_dimension", lambda spark, sf_dir: exploded(enc.reduce_dimension(vectors(spark, sf_dir, "image"), 64, 16, 0.25, 7)), _linear_sql(duck.effective_matrix(_REDUCE), 0.25))


_DENSE = compared("image", "dense")
_PAIR = compared("image", "double", scheme="pairing", m=5)
add("index_dense", lambda spark, sf_dir: index.build_index(vectors(spark, sf_dir, "image"), _DENSE), f"WITH {duck.codes_cte('image', _DENSE)}, {duck.keys_cte(_DENSE)} SELECT id, table_no, bucket_key FROM keys")
add("index_pairing", lambda spark, sf_dir: index.build_index(vectors(spark, sf_dir, "image"), _PAIR), f"WITH {duck.codes_cte('image', _PAIR)}, {duck.keys_cte(_PAIR)} SELECT id, table_no, bucket_key FROM keys")
add(
    "index_pairing_ordered",
    lambda spark, sf_dir: enc.bucket_keys(enc.encode(vectors(spark, sf_dir, "image"), _PAIR), _PAIR, ordered=True),
    f"WITH {duck.codes_cte('image', _PAIR)}, {duck.keys_cte(_PAIR, ordered=True)} SELECT id, table_no, bucket_key FROM keys",
)
add(
    "index_half_keys",
    lambda spark, sf_dir: enc.half_keys(enc.encode(vectors(spark, sf_dir, "image"), _PAIR), _PAIR),
    f"WITH {duck.codes_cte('image', _PAIR)} SELECT id, g::INTEGER AS half_no, array_to_string(codes[g * 4 + 1:g * 4 + 4], ',') AS half_key FROM codes CROSS JOIN range(5) r(g)",
)


def _candidates(params: LshParams, workload: str, dedup: str):
    def run(spark, sf_dir):
        q, p = parts(spark, sf_dir, workload)
        return search.candidates(q, p, params, dedup)

    return run


def _candidates_sql(params: LshParams, workload: str) -> str:
    return f"WITH {duck.codes_cte(workload, params)}, {duck.keys_cte(params)}, {duck.candidates_cte(workload)} SELECT qid, id FROM cands"


for _n in COMPARED:
    add(f"candidates_{_n}", _candidates(compared("image", _n), "image", "distinct"), _candidates_sql(compared("image", _n), "image"))
add("candidates_first_collision", _candidates(compared("image", "double"), "image", "first_collision"), _candidates_sql(compared("image", "double"), "image"))
add("candidates_pairing", _candidates(_PAIR, "image", "distinct"), _candidates_sql(_PAIR, "image"))
add("candidates_pairing_first_collision", _candidates(_PAIR, "image", "first_collision"), _candidates_sql(_PAIR, "image"))
add("candidates_pairing_count", _candidates(_PAIR, "image", "count"), _candidates_sql(_PAIR, "image"))


def _set_query(kind: str):
    def run(spark, sf_dir):
        q, p = parts(spark, sf_dir, "image")
        a, b = (search.candidates(q, p, compared("image", n)) for n in ("dense", "double"))
        return {"union": a.union(b).distinct, "intersect": lambda: a.intersect(b), "except": lambda: a.exceptAll(b)}[kind]()

    return run


for _kind in ("union", "intersect", "except"):
    _a, _b = compared("image", "dense"), compared("image", "double")
    add(
        f"cands_{_kind}",
        _set_query(_kind),
        f"WITH {duck.codes_cte('image', _a)}, {duck.keys_cte(_a)}, {duck.candidates_cte('image')}, {duck.codes_cte('image', _b, '2')}, {duck.keys_cte(_b, '2')}, {duck.candidates_cte('image', '2')} SELECT qid, id FROM cands {_kind.upper()} SELECT qid, id FROM cands2",
    )


def shown(found: DataFrame) -> DataFrame:
    return found.select("qid", "id", F.round("dist", 4).alias("dist"))


def _search(params: LshParams, workload: str, strategy: str):
    def run(spark, sf_dir):
        q, p = parts(spark, sf_dir, workload)
        return shown(search.range_search(q, p, params, WORKLOADS[workload][2], strategy))

    return run


def _search_sql(params: LshParams, workload: str) -> str:
    return f"WITH {duck.search_cte(workload, params, WORKLOADS[workload][2])} SELECT qid, id, round(dist, 4) AS dist FROM found"


for _n in COMPARED:
    add(f"rnn_{_n}", _search(compared("image", _n), "image", "broadcast_scan"), _search_sql(compared("image", _n), "image"))
    add(f"rnn_{_n}_series", _search(compared("user_series", _n, tables=4), "user_series", "broadcast_scan"), _search_sql(compared("user_series", _n, tables=4), "user_series"))
    add(f"rnn_{_n}_part", _search(compared("part_series", _n, tables=3), "part_series", "broadcast_scan"), _search_sql(compared("part_series", _n, tables=3), "part_series"))
    add(f"rnn_{_n}_hours", _search(compared("user_hours", _n, k=4, tables=2), "user_hours", "broadcast_scan"), _search_sql(compared("user_hours", _n, k=4, tables=2), "user_hours"))
    add(f"rnn_{_n}_docs", _search(compared("digits", _n, k=12, tables=3), "digits", "broadcast_scan"), _search_sql(compared("digits", _n, k=12, tables=3), "digits"))
    add(f"rnn_{_n}_proteins", _search(compared("proteins", _n, scheme="pairing", k=16, m=22), "proteins", "broadcast_scan"))
add("rnn_shuffle_join", _search(compared("image", "double"), "image", "shuffle_join"), _search_sql(compared("image", "double"), "image"))
add("rnn_auto", _search(compared("image", "double"), "image", "auto"), _search_sql(compared("image", "double"), "image"))
add("rnn_pairing_count", _search(_PAIR, "image", "pairing_count"), _search_sql(_PAIR, "image"))
add("rnn_pairing_scan", _search(_PAIR, "image", "broadcast_scan"), _search_sql(_PAIR, "image"))


def _brute(workload: str):
    return _search(params_for(workload, "double_hadamard"), workload, "brute_force")


for _w in ("image", "user_series", "digits"):
    add(
        "brute_force_rnn" if _w == "image" else f"brute_force_{_w}",
        _brute(_w),
        f"WITH v AS MATERIALIZED ({duck.VECTORS[_w]}), {duck.truth_cte(_w, WORKLOADS[_w][2])} SELECT qid, id, round(dist, 4) AS dist FROM truth",
    )


def _unpruned(spark, sf_dir):
    q, p = parts(spark, sf_dir, "image")
    return shown(search.range_search(q, p, _DENSE, 0.0, "broadcast_scan", prune=False))


add(
    "candidates_unpruned",
    _unpruned,
    f"WITH {duck.codes_cte('image', _DENSE)}, {duck.keys_cte(_DENSE)}, {duck.candidates_cte('image')} SELECT c.qid, c.id, round({duck.DIST}, 4) AS dist FROM cands c JOIN v q ON q.id = c.qid JOIN v p ON p.id = c.id",
)


def _report(workload: str, make, measure):
    """Rows of all compared families, one measure each."""

    def run(spark, sf_dir):
        q, p = parts(spark, sf_dir, workload)
        q, p = q.persist(), p.persist()
        truth = search.brute_force(q, p, WORKLOADS[workload][2], WORKLOADS[workload][1]).persist()
        rows = [measure(q, p, truth, make(workload, n)).withColumn("family", F.lit(n)) for n in COMPARED]
        return functools.reduce(DataFrame.unionByName, rows)

    return run


def _recall(q, p, truth, params):
    found = search.broadcast_scan(q, p, params, params.radius)
    m = metrics.macro_recall(found, truth)
    return m.select(F.round("macro_recall", 6).alias("macro_recall"), F.round("micro_recall", 6).alias("micro_recall"), "n_queries")


def _recall_sql(workload: str) -> str:
    r = WORKLOADS[workload][2]
    ctes, rows = [], []
    for i, n in enumerate(COMPARED):
        tag = "" if i == 0 else str(i)
        ctes.append(duck.search_cte(workload, compared(workload, n), r, tag))
        rows.append(f"SELECT '{n}' AS family, round(avg(f / n), 6) AS macro_recall, round(sum(f) / sum(n), 6) AS micro_recall, count(*) AS n_queries FROM (SELECT t.qid, count(*) AS n, count(f.id) AS f FROM truth t LEFT JOIN found{tag} f ON t.qid = f.qid AND t.id = f.id GROUP BY t.qid)")
    return f"WITH {', '.join(ctes)}, {duck.truth_cte(workload, r)} {' UNION ALL '.join(rows)}"


add("recall_by_family", _report("image", compared, _recall), _recall_sql("image"))
add("recall_by_family_series", _report("user_series", compared, _recall), _recall_sql("user_series"))


def _precision(q, p, truth, params):
    return metrics.precision(search.broadcast_scan(q, p, params, params.radius), truth).select("precision", "n_returned")


add("precision_by_family", _report("image", compared, _precision), "WITH " + ", ".join(duck.search_cte("image", compared("image", n), WORKLOADS["image"][2], "" if i == 0 else str(i)) for i, n in enumerate(COMPARED)) + " " + " UNION ALL ".join(f"SELECT '{n}' AS family, 1.0::DOUBLE AS precision, count(*) AS n_returned FROM found{'' if i == 0 else i}" for i, n in enumerate(COMPARED)))


def _counts(q, p, truth, params):
    seen = q.select("qid").join(search.candidate_numbers(q, p, params), "qid", "left").select(F.coalesce("n", F.lit(0)).alias("n"))
    return seen.agg(F.round(F.avg("n"), 4).alias("mean_candidates"), F.max("n").alias("most"), F.round(F.avg("n") / p.count(), 6).alias("selectivity"))


def _counts_sql() -> str:
    ctes, rows = [], []
    for i, n in enumerate(COMPARED):
        tag = "" if i == 0 else str(i)
        p = compared("image", n)
        ctes += [duck.codes_cte("image", p, tag), duck.keys_cte(p, tag), duck.candidates_cte("image", tag)]
        rows.append(f"SELECT '{n}' AS family, round(avg(n), 4) AS mean_candidates, max(n) AS most, round(avg(n) / (SELECT count(*) FROM v WHERE NOT ({duck.SPLITS['image']})), 6) AS selectivity FROM (SELECT v.id, count(c.id) AS n FROM v LEFT JOIN cands{tag} c ON c.qid = v.id WHERE v.{duck.SPLITS['image']} GROUP BY v.id)")
    return f"WITH {', '.join(ctes)} {' UNION ALL '.join(rows)}"


add("candidates_by_family", _report("image", compared, _counts), _counts_sql())


def _curve(params: LshParams):
    def run(spark, sf_dir):
        q, p = parts(spark, sf_dir, "image")
        rows = pairs.agreement_by_distance(q, p, params, 0.1)
        return rows.select("bin", F.round(F.col("agree") / F.col("n") / params.n_codes, 6).alias("rate"), F.col("n").alias("n_pairs"))

    return run


def _curve_sql(params: LshParams) -> str:
    s = duck.SPLITS["image"]
    return f"""WITH {duck.codes_cte('image', params)}, x AS (SELECT floor({duck.DIST} * 10)::INTEGER AS bin, len(list_filter(list_zip(a.codes, b.codes), lambda z: z[1] = z[2])) AS agree
      FROM (SELECT * FROM v WHERE {s}) q JOIN codes a ON a.id = q.id CROSS JOIN (SELECT * FROM v WHERE NOT ({s})) p JOIN codes b ON b.id = p.id)
      SELECT bin, round(avg(agree / {params.n_codes}), 6) AS rate, count(*) AS n_pairs FROM x GROUP BY bin"""


for _n in COMPARED:
    add(f"collision_curve_{_n}", _curve(compared("image", _n, tables=4)), _curve_sql(compared("image", _n, tables=4)))


def _distance_estimates(spark, sf_dir):
    """The distance at which the observed agreement of codes is expected, against the true one, by tenth of the distance."""
    params = compared("image", "double")
    grid = [round(i * 0.02, 2) for i in range(1, 300)]
    table = F.array(*[F.struct(F.lit(u * params.radius).alias("u"), F.lit(theory.collision_probability(u)).alias("p")) for u in grid])
    q, p = parts(spark, sf_dir, "image")
    rates = pairs.sums_by_agreement(q, p, params).select((F.col("agree") / params.n_codes).alias("rate"), "n", (F.col("total") / F.col("n")).alias("mean_dist"))
    best = F.array_min(F.transform(table, lambda e: F.struct(F.abs(e["p"] - F.col("rate")).alias("gap"), e["u"].alias("u"))))
    return rates.select(F.round("rate", 6).alias("rate"), "n", F.round("mean_dist", 4).alias("mean_dist"), F.round(best["u"], 6).alias("estimate"))


def _distance_estimates_sql() -> str:
    s, params = duck.SPLITS["image"], compared("image", "double")
    law = ", ".join(f"({round(i * 0.02, 2) * params.radius!r}::DOUBLE, {theory.collision_probability(round(i * 0.02, 2))!r}::DOUBLE)" for i in range(1, 300))
    return f"""WITH {duck.codes_cte('image', params)}, x AS (SELECT {duck.DIST} AS dist, len(list_filter(list_zip(a.codes, b.codes), lambda z: z[1] = z[2])) / {params.n_codes} AS rate
      FROM (SELECT * FROM v WHERE {s}) q JOIN codes a ON a.id = q.id CROSS JOIN (SELECT * FROM v WHERE NOT ({s})) p JOIN codes b ON b.id = p.id),
    r AS (SELECT rate, count(*) AS n, avg(dist) AS mean_dist FROM x GROUP BY rate), law(u, p) AS (VALUES {law}),
    e AS (SELECT rate, n, mean_dist, u, row_number() OVER (PARTITION BY rate ORDER BY abs(p - rate), u) AS place FROM r, law)
    SELECT round(rate, 6) AS rate, n, round(mean_dist, 4) AS mean_dist, round(u, 6) AS estimate FROM e WHERE place = 1"""


add("distance_estimates", _distance_estimates, _distance_estimates_sql())


def _angles(name: str, params: LshParams):
    def run(spark, sf_dir):
        """Bias and error of the angle read off sign disagreements; vectors of this workload have length 1."""
        q, p = parts(spark, sf_dir, "image")
        rows = pairs.sums_by_agreement(q, p, params, lambda dist: 2 * np.arcsin(np.minimum(1.0, dist / 2)))
        read = F.lit(math.pi) * (params.n_codes - F.col("agree")) / params.n_codes
        n, error, square = F.sum("n"), F.sum(read * F.col("n") - F.col("total")), F.sum(read * read * F.col("n") - 2 * read * F.col("total") + F.col("squares"))
        sums = rows.agg(n.alias("n"), (error / n).alias("mean"), (square / n).alias("square"))
        deviation = F.sqrt(F.greatest(F.lit(0.0), F.col("square") - F.col("mean") * F.col("mean")))
        return sums.select(F.lit(name).alias("family"), F.round("mean", 4).alias("bias"), F.round(F.when(F.col("n") > 0, deviation), 4).alias("deviation"), F.coalesce("n", F.lit(0)).cast("long").alias("n_pairs"))

    return run


def _angles_sql(name: str, params: LshParams) -> str:
    s = duck.SPLITS["image"]
    return f"""WITH {duck.codes_cte('image', params)}, x AS (SELECT pi() * len(list_filter(list_zip(a.codes, b.codes), lambda z: z[1] <> z[2])) / {params.n_codes} - 2 * asin(least(1.0, {duck.DIST} / 2)) AS error
      FROM (SELECT * FROM v WHERE {s}) q JOIN codes a ON a.id = q.id CROSS JOIN (SELECT * FROM v WHERE NOT ({s})) p JOIN codes b ON b.id = p.id)
      SELECT '{name}' AS family, round(avg(error), 4) AS bias, round(stddev_pop(error), 4) AS deviation, count(*) AS n_pairs FROM x"""


for _n in ("sign_dense", "sign_sparse_hadamard", "sign_double_hadamard"):
    _p = LshParams(family=_n, dim=64, k=16, tables=8)
    add(f"angle_estimates_{_n}", _angles(_n, _p), _angles_sql(_n, _p))


def _angle_search(spark, sf_dir):
    q, p = parts(spark, sf_dir, "image")
    found = search.angle_search(q, p, LshParams(family="sign_double_hadamard", dim=64, k=6, tables=6), 1.3)
    return found.select("qid", "id", F.round("angle", 4).alias("angle"))


_SIGN = LshParams(family="sign_double_hadamard", dim=64, k=6, tables=6)
_ANGLE = "acos(greatest(-1.0, least(1.0, list_dot_product(q.vec, p.vec) / sqrt(list_dot_product(q.vec, q.vec) * list_dot_product(p.vec, p.vec)))))"
add(
    "angle_search",
    _angle_search,
    f"WITH {duck.codes_cte('image', _SIGN)}, {duck.keys_cte(_SIGN)}, {duck.candidates_cte('image')} SELECT qid, id, round(a, 4) AS angle FROM (SELECT c.qid, c.id, {_ANGLE} AS a FROM cands c JOIN v q ON q.id = c.qid JOIN v p ON p.id = c.id) WHERE a <= 1.3",
)


def _knn(kind: str):
    def run(spark, sf_dir):
        q, p = parts(spark, sf_dir, "image")
        found = search.knn(q, p, compared("image", "double"), 10) if kind == "lsh" else search.ranked(search.brute_force(q, p, 10.0, 64), 10)
        return shown(found).join(found.select("qid", "id", "rank"), ["qid", "id"])

    return run


_RANK = "SELECT qid, id, round(dist, 4) AS dist, rank FROM (SELECT *, row_number() OVER (PARTITION BY qid ORDER BY dist, id)::INTEGER AS rank FROM {0}) WHERE rank <= 10"
add("knn_lsh", _knn("lsh"), f"WITH {duck.search_cte('image', compared('image', 'double'), 10.0)} {_RANK.format('found')}")
add("knn_exact", _knn("exact"), f"WITH v AS MATERIALIZED ({duck.VECTORS['image']}), {duck.truth_cte('image', 10.0)} {_RANK.format('truth')}")
