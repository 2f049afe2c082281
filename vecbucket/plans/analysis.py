"""Named queries of theory, diagnostics, tuning and the experiment reports."""

from __future__ import annotations

from concurrent.futures import ThreadPoolExecutor
from functools import reduce

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from vecbucket.functions import theory
from vecbucket.functions.families import precondition as precondition_rows
from vecbucket.functions.hadamard import hadamard_column, hadamard_entry, hadamard_matrix
from vecbucket.functions.randomness import random_signs, sparse_gaussian_matrix
from vecbucket.operators import metrics, search
from vecbucket.operators.encode import encode, precondition
from vecbucket.operators.storage import fresh_path, materialise
from vecbucket.params import LshParams
from vecbucket.plans import duck, experiments, tuning
from vecbucket.plans.methods import COMPARED, compared, exploded, params_for, parts, vectors
from vecbucket.sources.vectors import distance, is_complete, packed, table
from vecbucket.sources.workloads import WORKLOADS

CATALOG: dict = {}


def add(name: str, query, sql: str | None = None) -> None:
    if name in CATALOG:
        raise ValueError(f"two queries named {name}")
    CATALOG[name] = (query, sql)


def _values(rows, names: str) -> str:
    return f"SELECT * FROM (VALUES {', '.join(rows)}) AS t({names})"


# theory at the distances, lengths and energies that the tables have: Spark by closed form, SQL by quadrature over the half-normal density
def _p_of(u: str, steps: int = 10000) -> str:
    h = 4 / steps
    return f"(SELECT sum(2 / (({u}) * sqrt(2 * pi())) * exp(-power(t / ({u}), 2) / 2) * (1 - t / 4.0) * {h}) FROM (SELECT (i + 0.5) * {h} AS t FROM range({steps}) r(i)))"


_UNIT = WORKLOADS["image"][2]
_NEXT = f"WITH v AS MATERIALIZED ({duck.VECTORS['image']}), d AS (SELECT q.id, {duck.DIST} / {_UNIT!r}::DOUBLE AS u FROM v q JOIN v p ON p.id = q.id + 1)"


def _next_distances(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(id, u): the distance of a vector to that of the next id, in units of the radius."""
    v = vectors(spark, sf_dir, "image")
    after = v.select((F.col("id") - 1).alias("id"), F.col("vec").alias("other"))
    return v.join(after, "id").select("id", (distance(F.col("vec"), F.col("other")) / _UNIT).alias("u"))


def _collision_table(spark: SparkSession, sf_dir: str) -> DataFrame:
    """How likely codes and keys of eight agree at the hundredths of distance that neighbours by id have."""
    from vecbucket.functions.sql import collision_probability_column

    u = _next_distances(spark, sf_dir).groupBy(F.round("u", 2).alias("u")).agg(F.count("*").alias("n_pairs"))
    p = collision_probability_column(F.col("u"), 4.0)
    return u.select("u", "n_pairs", F.round(p, 6).alias("p"), F.round(F.pow(p, 8), 6).alias("p8"))


add("collision_table", _collision_table, f"{_NEXT}, g AS (SELECT round(u, 2) AS u, count(*) AS n_pairs FROM d GROUP BY 1) SELECT u, n_pairs, round(p, 6) AS p, round(power(p, 8), 6) AS p8 FROM (SELECT u, n_pairs, CASE WHEN u > 0 THEN {_p_of('greatest(u, 0.01)', 40000)} ELSE 1 END AS p FROM g)")


def _recall_plan(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Tables and half-keys that a recall of 0.9 asks for at the mean distance of neighbours by id, label by label."""
    labels = table(spark, sf_dir, "embeddings").select(F.col("vec_id").alias("id"), "label")
    means = _next_distances(spark, sf_dir).join(labels, "id").groupBy("label").agg(F.round(F.avg("u"), 2).alias("u"))
    at = means.where("u > 0").withColumn("k", F.explode(F.array(*[F.lit(k) for k in (4, 8, 12, 16, 20, 24)])))
    plan = F.udf(lambda u, k: (theory.tables_for_recall(k, u), theory.halves_for_recall(k, u), round(theory.expected_recall(u, k, 20), 6), round(theory.pairing_recall(u, k, 20), 6)), "tables long, halves long, recall20 double, pairing20 double")
    return at.select("label", "u", "k", plan("u", "k").alias("plan")).select("label", "u", "k", "plan.*")


add(
    "tables_for_recall",
    _recall_plan,
    f"""{_NEXT}, m AS (SELECT label, round(avg(u), 2) AS u FROM d JOIN embeddings ON vec_id = id GROUP BY label), p AS (SELECT label, u, {_p_of('u', 40000)} AS p FROM m WHERE u > 0),
    g AS (SELECT label, u, k::INTEGER AS k, power(p, k) AS b, power(p, k / 2) AS s FROM p, (VALUES (4), (8), (12), (16), (20), (24)) AS v(k))
    SELECT label, u, k, greatest(1, ceil(ln(0.1) / ln(1 - least(b, 1 - 1e-15))))::BIGINT AS tables,
      (SELECT min(m) FROM range(2, 2000) r(m) WHERE 1 - power(1 - s, m) - m * s * power(1 - s, m - 1) >= 0.9) AS halves,
      round(1 - power(1 - b, 20), 6) AS recall20, round(1 - power(1 - s, 20) - 20 * s * power(1 - s, 19), 6) AS pairing20 FROM g""",
)


def _lengths(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(d): characters of each text that has two or more."""
    return table(spark, sf_dir, "documents").select(F.length("text").alias("d")).where("d >= 2")


def _log2_up(d):
    return F.length(F.bin(d.cast("long") - 1))


_LENGTHS = "SELECT length(text)::INTEGER AS d FROM documents WHERE length(text) >= 2"
add(
    "theoretical_density",
    lambda spark, sf_dir: _lengths(spark, sf_dir).groupBy("d").agg(F.count("*").alias("n_texts")).select("d", "n_texts", F.udf(lambda d: round(theory.theoretical_density(d), 6), "double")("d").alias("q")),
    f"SELECT d, count(*) AS n_texts, round(least(1, ln(10) / 0.25 * ln(d / 0.1) / d), 6) AS q FROM ({_LENGTHS}) GROUP BY d",
)


_SPACE = [(k, theory.tables_for_recall(k), theory.halves_for_recall(k)) for k in (4, 8, 12, 16)]


def _space(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Rows that an index of the vectors has; each carries an id."""
    rows = []
    for k, t, m in _SPACE:
        rows += [(k, "independent", t), (k, "pairing_ordered", m * (m - 1)), (k, "pairing", m * (m - 1) // 2), (k, "half_keys", m)]
    n = vectors(spark, sf_dir, "image").agg(F.count("id").alias("n"))
    return spark.createDataFrame(rows, "k int, scheme string, tables int").crossJoin(F.broadcast(n)).select("k", "scheme", "tables", (F.col("n") * F.col("tables")).alias("index_rows"))


add(
    "space_by_config",
    _space,
    f"""WITH g(k, t, m) AS (VALUES {', '.join(map(str, _SPACE))}), n AS (SELECT count(*) AS n FROM embeddings), r AS (
    SELECT k, 'independent' AS scheme, t AS tables FROM g UNION ALL SELECT k, 'pairing_ordered', m * (m - 1) FROM g UNION ALL SELECT k, 'pairing', m * (m - 1) // 2 FROM g UNION ALL SELECT k, 'half_keys', m FROM g)
    SELECT k::INTEGER AS k, scheme, tables::INTEGER AS tables, n * tables AS index_rows FROM r, n""",
)


def _cost_model(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Operations to hash a vector as long as a text has characters, at the least power of two from 64 on that holds it."""
    bases = {name: LshParams(family=family, dim=64, k=16, m=22, scheme="pairing", **own) for name, (family, own) in COMPARED.items()}
    padded = F.pow(F.lit(2.0), F.greatest(F.lit(6), _log2_up(F.col("d")))).cast("int")
    dims = _lengths(spark, sf_dir).groupBy(padded.alias("d")).agg(F.count("*").alias("n_texts"))
    ops = F.udf(lambda d, name: round(theory.hash_ops(bases[name].with_(dim=d)), 3), "double")
    named = dims.withColumn("family", F.explode(F.array(*[F.lit(name) for name in bases])))
    return named.select("d", "n_texts", "family", F.lit(bases["dense"].n_codes).alias("n_codes"), ops("d", "family").alias("hash_ops"))


add(
    "cost_model_by_config",
    _cost_model,
    f"""SELECT d, n_texts, family, 176::INTEGER AS n_codes, round(CASE family WHEN 'dense' THEN d * 176 WHEN 'sparse_q50' THEN d * log2(d) + 0.5 * d * 176
      WHEN 'sparse_q25' THEN d * log2(d) + 0.25 * d * 176 ELSE ceil(176 / d) * 2 * d * log2(d) + 176 END, 3)::DOUBLE AS hash_ops
    FROM (SELECT greatest(64, power(2, ceil(log2(d))))::INTEGER AS d, count(*) AS n_texts FROM ({_LENGTHS}) GROUP BY 1), (VALUES ('dense'), ('sparse_q50'), ('sparse_q25'), ('double')) AS f(family)""",
)


def _bounds(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Bounds of the double transform on vectors as long as a text has characters, by the power of two that holds it."""

    def both(k, lg):
        low, high = theory.double_bounds(1.0, k, theory.coherence_theory(1 << lg), 0.01) or (None, None)
        return None if low is None else round(low, 6), None if high is None else round(high, 6), round(theory.bucket_probability(1.0, k), 6)

    sizes = _lengths(spark, sf_dir).groupBy(_log2_up(F.col("d")).alias("log_d")).agg(F.count("*").alias("n_texts"))
    at = sizes.withColumn("k", F.explode(F.array(*[F.lit(k) for k in (1, 2, 4, 8)])))
    return at.select("k", "log_d", "n_texts", F.udf(both, "low double, high double, ideal double")("k", "log_d").alias("b")).select("k", "log_d", "n_texts", "b.*")


add(
    "double_bound_check",
    _bounds,
    f"""WITH t AS (SELECT ceil(log2(d))::INTEGER AS lg, count(*) AS n_texts FROM ({_LENGTHS}) GROUP BY 1), g AS (SELECT k, lg, n_texts, k * sqrt(2 * ln(power(2, lg)) / power(2, lg) * ln(power(2, lg) / 0.01)) AS e FROM (VALUES (1), (2), (4), (8)) a(k), t),
    h AS (SELECT *, 2 * e < 1 AND power(1 + e, k) < 2 AS ok, CASE WHEN 2 * e < 1 AND power(1 + e, k) < 2 THEN e ELSE 0 END AS f FROM g)
    SELECT k::INTEGER AS k, lg AS log_d, n_texts,
      CASE WHEN ok THEN round(greatest(0, power((1 - f) / (1 + f), k / 2) * power({_p_of('sqrt(1 - f)')}, k) - 0.02), 6) END AS low,
      CASE WHEN ok THEN round(least(1, power((1 - f) / (1 - 2 * f), k / 2) / sqrt(2 - power(1 + f, k)) * power({_p_of('sqrt((1 - f) / (1 - 2 * f))')}, k) + 0.02), 6) END AS high,
      round(power({_p_of('1.0')}, k), 6) AS ideal FROM h""",
)


# building blocks
def _entries(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The entries of the matrix of order 64 that the keys of order lines pick, row by part and column by supplier."""
    picked = table(spark, sf_dir, "lineitem").groupBy(F.col("l_partkey").bitwiseAND(63).alias("i"), F.col("l_suppkey").bitwiseAND(63).alias("j")).agg(F.count("*").alias("n_lines"))
    return picked.select("i", "j", "n_lines", F.udf(lambda i, j: None if i is None or j is None else int(hadamard_entry(i, j)), "int")("i", "j").alias("h"))


add(
    "hadamard_entries",
    _entries,
    "SELECT i, j, n_lines, CASE WHEN bit_count((i & j)::BIGINT) % 2 = 0 THEN 1 WHEN i IS NOT NULL AND j IS NOT NULL THEN -1 END::INTEGER AS h FROM (SELECT l_partkey & 63 AS i, l_suppkey & 63 AS j, count(*) AS n_lines FROM lineitem GROUP BY ALL)",
)
add("hadamard_native", lambda spark, sf_dir: exploded(vectors(spark, sf_dir, "image").select("id", hadamard_column(F.col("vec"), 64).alias("vec"))), f"WITH v AS ({duck.VECTORS['image']}) SELECT id, i::INTEGER AS pos, round(list_sum(list_transform(vec, lambda x, k: x * CASE WHEN bit_count(((k - 1) & i)::BIGINT) % 2 = 0 THEN 1 ELSE -1 END)), 6) + 0.0 AS value FROM v, range(64) r(i)")
_ROTATED = f"(SELECT id, list(list_dot_product(vec, row) ORDER BY c) AS vec FROM v CROSS JOIN {duck.matrix_values(hadamard_matrix(64) / 8 * random_signs(7, 64), np.zeros(64))} GROUP BY id)"


def _densification(spark: SparkSession, sf_dir: str) -> DataFrame:
    rotated = precondition(vectors(spark, sf_dir, "image"), 64, 7)
    bound = theory.densification_bound(64)
    return rotated.select("id", F.round(F.array_max(F.transform("vec", F.abs)), 6).alias("linf"), F.lit(round(bound, 6)).alias("bound"), (F.array_max(F.transform("vec", F.abs)) <= bound).alias("within"))


_B = theory.densification_bound(64)
add("densification_check", _densification, f"WITH v AS ({duck.VECTORS['image']}) SELECT id, round(list_max(list_transform(vec, lambda x: abs(x))), 6) AS linf, {round(_B, 6)!r}::DOUBLE AS bound, list_max(list_transform(vec, lambda x: abs(x))) <= {_B!r} AS within FROM {_ROTATED}")
_MASK = [int(x != 0) for x in sparse_gaussian_matrix(7, 1, 64, 0.5)[0]]


def _sampled_energy(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Energy of a vector on the coordinates that one row of the sparse matrix keeps, over its expectation."""
    mask = F.array(*[F.lit(float(x)) for x in _MASK])
    kept = F.aggregate(F.zip_with("vec", mask, lambda x, m: x * x * m), F.lit(0.0), lambda a, x: a + x)
    return precondition(vectors(spark, sf_dir, "image"), 64, 7).select("id", F.round(kept / 0.5, 6).alias("energy"))


add("sampled_energy_check", _sampled_energy, f"WITH v AS ({duck.VECTORS['image']}) SELECT id, round(list_sum(list_transform(list_zip(vec, {duck.literal_list(_MASK)}), lambda z: z[1] * z[1] * z[2])) / 0.5, 6) AS energy FROM {_ROTATED}")


def _sparse_bounds(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Bounds of the sparse projection, at the hundredths by which the sampled energy of the vectors is off."""
    off = _sampled_energy(spark, sf_dir).groupBy(F.round(F.abs(F.col("energy") - 1), 2).alias("eps")).agg(F.count("*").alias("n_vectors")).where("eps < 1")
    at = off.withColumn("k", F.explode(F.array(*[F.lit(k) for k in (1, 4, 8)])))
    both = F.udf(lambda k, eps: tuple(round(x, 6) for x in theory.sparse_bounds(1.0, k, eps, 0.001)), "low double, high double")
    return at.select("k", "eps", "n_vectors", both("k", "eps").alias("b")).select("k", "eps", "n_vectors", "b.*")


add(
    "sparse_bound_check",
    _sparse_bounds,
    f"""WITH v AS ({duck.VECTORS['image']}), w AS (SELECT round(list_sum(list_transform(list_zip(vec, {duck.literal_list(_MASK)}), lambda z: z[1] * z[1] * z[2])) / 0.5, 6) AS energy FROM {_ROTATED}),
    b AS (SELECT round(abs(energy - 1), 2) AS eps, count(*) AS n_vectors FROM w GROUP BY 1)
    SELECT k::INTEGER AS k, eps, n_vectors, round(greatest(0, power({_p_of('1 + eps')}, k) - (k + 1) * 0.001), 6) AS low, round(least(1, power({_p_of('1 - eps')}, k) + (k + 1) * 0.001), 6) AS high
    FROM (VALUES (1), (4), (8)) a(k), b WHERE eps < 1""",
)


def _coherence(spark: SparkSession, sf_dir: str) -> DataFrame:
    """For each rotated vector, the greatest inner product of two distinct rows' sign patterns over it: one transform of its
    squares has them all, as rows multiply to rows."""
    squares = precondition(vectors(spark, sf_dir, "image"), 64, 7).select("id", F.transform("vec", lambda x: x * x).alias("s"))
    spectrum = hadamard_column(F.col("s"), 64)
    return squares.select("id", F.round(F.array_max(F.transform(F.slice(spectrum, 2, 63), F.abs)), 6).alias("gamma"))


add("coherence_check", _coherence, f"WITH v AS ({duck.VECTORS['image']}), w AS {_ROTATED}, x AS (SELECT id, i, list_sum(list_transform(vec, lambda a, k: a * a * CASE WHEN bit_count(((k - 1) & i)::BIGINT) % 2 = 0 THEN 1 ELSE -1 END)) AS s FROM w, range(1, 64) r(i)) SELECT id, round(max(abs(s)), 6) AS gamma FROM x GROUP BY id")


def _covariance(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Covariance of the first four outputs of the double transform of each vector: one transform of its squares has all."""
    spectrum = hadamard_column(F.transform("vec", lambda x: x * x), 64)
    four = F.sequence(F.lit(0), F.lit(3))
    own = vectors(spark, sf_dir, "image").where(is_complete(F.col("vec"), 64)).select("id", F.slice(spectrum, 1, 4).alias("s"))
    rows = own.select("id", "s", F.explode(four).alias("i")).select("id", "s", "i", F.explode(four).alias("j"))
    return rows.select("id", "i", "j", (F.round(F.get("s", F.col("i").bitwiseXOR(F.col("j"))), 6) + 0.0).alias("covariance"))


add("projection_covariance", _covariance, f"WITH v AS ({duck.VECTORS['image']}) SELECT id, i::INTEGER AS i, j::INTEGER AS j, round(list_sum(list_transform(vec, lambda z, l: z * z * CASE WHEN bit_count((i & (l - 1))::BIGINT) % 2 = bit_count((j & (l - 1))::BIGINT) % 2 THEN 1 ELSE -1 END)), 6) + 0.0 AS covariance FROM v, range(4) a(i), range(4) b(j)")


def _joint(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Monte Carlo of the joint collision of k outputs against independence, for differences that point as a label's mean vector does:
    as given, and flattened by the rotation."""
    from vecbucket.functions.sql import mean_vector

    def rate(mean, shape, k):
        z = np.asarray(mean, float)
        length = float(np.linalg.norm(z))
        if not length > 0:
            return None
        z = z / length if shape == "given" else precondition_rows(z[None, :] / length, 7)[0]
        return theory.joint_collision(z, np.arange(k), 4.0, 20000)

    v = table(spark, sf_dir, "embeddings").select("label", F.col("embedding").cast("array<double>").alias("vec")).where(is_complete(F.col("vec"), 64))
    means = v.groupBy("label").agg(mean_vector("vec").alias("mean"))
    at = means.select("label", "mean", F.explode(F.array(F.lit("given"), F.lit("rotated"))).alias("shape"))
    at = at.select("*", F.explode(F.array(*[F.lit(k) for k in (1, 2, 4, 8)])).alias("k"))
    law = F.udf(lambda k: theory.bucket_probability(1.0, k), "double")
    return at.select("label", "shape", "k", F.udf(rate, "double")("mean", "shape", "k").alias("joint"), law("k").alias("independent"))


add("joint_collision_check", _joint)


# workload preparation
def _series(workload: str):
    return lambda spark, sf_dir: exploded(vectors(spark, sf_dir, workload))


for _w in ("user_series", "part_series"):
    add(f"zscore_{_w}", _series(_w), f"WITH v AS ({duck.VECTORS[_w]}) SELECT id, unnest(range(0, len(vec)))::INTEGER AS pos, round(unnest(vec), 6) + 0.0 AS value FROM v")
for _w, _n in (("digits", "doc_ngram_counts"), ("proteins", "labelled_ngram_counts")):
    add(
        _n,
        lambda spark, sf_dir, w=_w: vectors(spark, sf_dir, w).select("id", F.posexplode("vec").alias("cell", "n")).where("n > 0").select("id", "cell", F.col("n").cast("long").alias("n")),
        f"WITH v AS ({duck.VECTORS[_w]}), x AS (SELECT id, unnest(range(0, len(vec)))::INTEGER AS cell, unnest(vec)::BIGINT AS n FROM v) SELECT * FROM x WHERE n > 0",
    )


def _calibrated(workload: str):
    def run(spark, sf_dir):
        q, p = parts(spark, sf_dir, workload)
        return tuning.calibrate_radius(q, p, WORKLOADS[workload][1]).select("target", F.round("radius", 4).alias("radius"))

    return run


for _w in ("image", "user_series", "part_series", "digits"):
    _s = duck.SPLITS[_w]
    add(
        f"radius_calibration_{_w}",
        _calibrated(_w),
        f"""WITH v AS MATERIALIZED ({duck.VECTORS[_w]}), d AS (SELECT {duck.DIST} AS d FROM (SELECT * FROM v WHERE {_s}) q CROSS JOIN (SELECT * FROM v WHERE NOT ({_s})) p),
        c AS (SELECT count(*) FILTER ({_s}) AS nq, count(*) AS n FROM v), o AS (SELECT d, row_number() OVER (ORDER BY d) AS i FROM d)
        SELECT t::INTEGER AS target, round(avg(d), 4) AS radius FROM o, c, (VALUES (10), (25), (50), (100)) AS g(t) WHERE i IN (t * nq, t * nq + 1) GROUP BY t""",
    )


def _grid(spark: SparkSession, sf_dir: str) -> DataFrame:
    q, p = parts(spark, sf_dir, "image")
    base = compared("image", "double", scheme="pairing")
    grid = tuning.evaluate_grid(q, p, base, base.radius, (4, 8), (4, 8))
    return grid.select("k", "m", F.round("recall", 6).alias("recall"), F.round("candidates", 4).alias("candidates"), "hash_ops", F.round("filter_ops", 2).alias("filter_ops"))


def _grid_sql() -> str:
    base = compared("image", "double", scheme="pairing")
    top = base.with_(k=8, m=8)
    s = duck.SPLITS["image"]
    ops = {(k, m): theory.hash_ops(top.with_(k=k, m=m)) for k in (4, 8) for m in (4, 8)}
    return f"""WITH {duck.codes_cte('image', top)}, x AS (SELECT q.id AS qid, p.id, {duck.DIST} <= {base.radius!r} AS near, a.codes AS a, b.codes AS b
      FROM (SELECT * FROM v WHERE {s}) q JOIN codes a ON a.id = q.id CROSS JOIN (SELECT * FROM v WHERE NOT ({s})) p JOIN codes b ON b.id = p.id),
    g(k, m, h) AS (VALUES {', '.join(f'({k}, {m}, {h!r}::DOUBLE)' for (k, m), h in ops.items())}),
    y AS (SELECT qid, near, k, m, h, len(list_filter(range(0, m), lambda e: a[e * 4 + 1:e * 4 + k // 2] = b[e * 4 + 1:e * 4 + k // 2])) >= 2 AS hit FROM x, g),
    z AS (SELECT k, m, h, qid, count(*) FILTER (near) AS t, count(*) FILTER (near AND hit) AS f, count(*) FILTER (hit) AS c FROM y GROUP BY ALL)
    SELECT k::INTEGER AS k, m::INTEGER AS m, round(avg(CASE WHEN t > 0 THEN f / t END), 6) AS recall, round(avg(c), 4) AS candidates, h AS hash_ops, round(avg(c) * 64, 2) AS filter_ops FROM z GROUP BY k, m, h"""


add("grid_table", _grid, _grid_sql())


SCANNED = ((8, 4), (8, 8))


def _scanned(name: str):
    """The grid of the comparison, on the image vectors at one radius."""

    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        q, p = parts(spark, sf_dir, "image")
        base = compared("image", name, scheme="pairing")
        grid = experiments.grid(q, p, "image", {name: base}, {10: base.radius}, SCANNED)
        return grid.select("family", "k", "m", "tables", F.round("recall", 6).alias("recall"), F.round("micro_recall", 6).alias("micro_recall"), F.round("candidates", 4).alias("candidates"), "hash_ops", F.round("ops", 2).alias("ops"))

    return run


def _scanned_sql(name: str) -> str:
    base, s, ms = compared("image", name, scheme="pairing"), duck.SPLITS["image"], [m for _, m in SCANNED]
    top = base.with_(k=8, m=max(ms))
    ops = ", ".join(f"({m}, {theory.hash_ops(top.with_(m=m))!r}::DOUBLE)" for m in ms)
    half = top.width
    return f"""WITH {duck.codes_cte('image', top)}, x AS (SELECT q.id AS qid, {duck.DIST} <= {base.radius!r} AS near, a.codes AS a, b.codes AS b
      FROM (SELECT * FROM v WHERE {s}) q JOIN codes a ON a.id = q.id CROSS JOIN (SELECT * FROM v WHERE NOT ({s})) p JOIN codes b ON b.id = p.id),
    g(m, h) AS (VALUES {ops}),
    y AS (SELECT qid, near, m, h, len(list_filter(range(0, m), lambda e: a[e * {half} + 1:e * {half} + {half}] = b[e * {half} + 1:e * {half} + {half}])) >= 2 AS hit FROM x, g),
    z AS (SELECT m, h, qid, count(*) FILTER (near) AS t, count(*) FILTER (near AND hit) AS f, count(*) FILTER (hit) AS c FROM y GROUP BY ALL)
    SELECT '{name}' AS family, {top.k}::INTEGER AS k, m::INTEGER AS m, (m * (m - 1))::INTEGER AS tables, round(avg(CASE WHEN t > 0 THEN f / t END), 6) AS recall, round(sum(f) / sum(t), 6) AS micro_recall,
      round(avg(c), 4) AS candidates, h AS hash_ops, round(h + avg(c) * 64, 2) AS ops FROM z GROUP BY m, h"""


for _n in COMPARED:
    add(f"grid_scan_{_n}", _scanned(_n), _scanned_sql(_n))


def _scanned_report(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Rows of the scanned grid of all families: those of the report that hold no seconds."""
    q, p = parts(spark, sf_dir, "image")
    bases = {name: compared("image", name, scheme="pairing") for name in COMPARED}
    cells = experiments.grid(q, p, "image", bases, {10: WORKLOADS["image"][2]}, SCANNED)
    return cells.select("family", "m", F.round("recall", 6).alias("recall"), F.round("candidates", 4).alias("candidates"))


_REPORT_SQL = " UNION ALL ".join(f"SELECT family, m, recall, candidates FROM ({_scanned_sql(n)})" for n in COMPARED)


def _grouped(kind: str):
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        rows, measures = _scanned_report(spark, sf_dir), [F.count("*").alias("n"), F.max("recall").alias("recall"), F.min("candidates").alias("candidates")]
        if kind == "sets":
            return rows.groupingSets([["family"], ["m"], []], "family", "m").agg(*measures)
        return getattr(rows, kind)("family", "m").agg(*measures)

    return run


for _kind, _clause in (("cube", "CUBE (family, m)"), ("rollup", "ROLLUP (family, m)"), ("sets", "GROUPING SETS ((family), (m), ())")):
    add(f"report_{_kind}", _grouped(_kind), f"SELECT family, m, count(*) AS n, max(recall) AS recall, min(candidates) AS candidates FROM ({_REPORT_SQL}) GROUP BY {_clause}")


def _pivot(spark: SparkSession, sf_dir: str) -> DataFrame:
    by_m = _scanned_report(spark, sf_dir).groupBy("family").pivot("m", [m for _, m in SCANNED]).agg(F.max("recall"))
    return by_m.select("family", *[F.col(str(m)).alias(f"recall_{m}") for _, m in SCANNED])


add("report_pivot", _pivot, f"SELECT family, {', '.join(f'max(recall) FILTER (m = {m}) AS recall_{m}' for _, m in SCANNED)} FROM ({_REPORT_SQL}) GROUP BY family")


_VECTORS: dict[tuple, DataFrame] = {}
#: Tasks a core from which tables are read as they were written.
EVEN = 4


def searched(spark: SparkSession, sf_dir: str, workload: str, pack: bool = False) -> tuple[DataFrame, DataFrame]:
    """Queries and points of the experiments, written before: the rows whose id is divisible by 100 against all rows. `experiments` leaves
    out a query's own row. They are written once a session and tables, as they are or packed. Tables
    that would be read by fewer tasks than there are cores, or by few of unlike size, are written again in as many files."""
    key = (spark.sparkContext.applicationId, sf_dir, workload, pack)
    if key not in _VECTORS:
        made, cores = vectors(spark, sf_dir, workload), spark.sparkContext.defaultParallelism
        points = materialise(packed(made, WORKLOADS[workload][1]) if pack else made, "vectors")
        parts_now = points.rdd.getNumPartitions()
        if parts_now < cores or pack and cores < parts_now < EVEN * cores:
            points = materialise(points.repartition(cores * max(1, parts_now // cores)), "vectors")
        _VECTORS[key] = points
    points = _VECTORS[key]
    return points.where("id % 100 = 0").select(F.col("id").alias("qid"), F.col("vec").alias("qvec")), points


def _sweep(spark: SparkSession, sf_dir: str) -> DataFrame:
    """How recall, candidates and cost move with the width of keys and the number of half-keys, beside the recall that theory gives a pair at the radius."""
    q, p = searched(spark, sf_dir, "digits")
    radii = experiments.calibrate(q, p, WORKLOADS["digits"][1], (10,))
    cells = experiments.grid(q, p, "digits", {name: compared("digits", name, scheme="pairing") for name in COMPARED}, radii)
    law = spark.createDataFrame([(k, m, theory.pairing_recall(1.0, k, m)) for k, m in experiments.theory_pairs(compared("digits", "dense", scheme="pairing"))], "k int, m int, expected double")
    return cells.join(F.broadcast(law), ["k", "m"])


add("parameter_sweep", _sweep)

#: Variants of the transforms beside the four compared ones.
VARIANTS = {
    "dense": ("dense_gaussian", {}),
    **{f"sparse_q{round(100 * density):02d}": ("sparse_hadamard", {"density": density}) for density in (1.0, 0.5, 0.25, 0.1, 0.02)},
    "double": ("double_hadamard", {}),
    "double_unpermuted": ("double_hadamard", {"permute": False}),
    "double_four_rotations": ("double_hadamard", {"rotations": 4}),
}


def _variants(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The comparison among variants: densities, no permutation, several rotations. n-gram counts, first radius."""
    q, p = searched(spark, sf_dir, "digits")
    radii = experiments.calibrate(q, p, WORKLOADS["digits"][1], (10,))
    bases = {name: params_for("digits", family, scheme="pairing", **own) for name, (family, own) in VARIANTS.items()}
    return experiments.choose(experiments.grid(q, p, "digits", bases, radii))


add("variant_comparison", _variants)


#: Widths and numbers of half-keys that are searched.
CHOICE = ((4, 6, 8), (6, 10, 16))


def _choice(spark: SparkSession, sf_dir: str) -> DataFrame:
    q, p = (materialise(side, "vectors") for side in parts(spark, sf_dir, "user_series"))
    rows = None
    for name in COMPARED:
        base = compared("user_series", name, scheme="pairing")
        best = tuning.grid_search(q, p, base, base.radius, *CHOICE).select(F.lit(name).alias("family"), "k", "m", *[F.round(c, 6).alias(c) for c in ("recall", "candidates", "hash_ops", "filter_ops")])
        rows = best if rows is None else rows.unionAll(best)
    return rows


def _choice_sql() -> str:
    s, dim, each = duck.SPLITS["user_series"], WORKLOADS["user_series"][1], []
    for name in COMPARED:
        base = compared("user_series", name, scheme="pairing")
        top = base.with_(k=max(CHOICE[0]), m=max(CHOICE[1]))
        half = top.width
        ops = ", ".join(f"({k}, {m}, {theory.hash_ops(top.with_(k=k, m=m))!r}::DOUBLE)" for k in CHOICE[0] for m in CHOICE[1])
        each.append(
            f"""SELECT * FROM (WITH {duck.codes_cte('user_series', top)}, x AS (SELECT q.id AS qid, {duck.DIST} <= {base.radius!r} AS near, a.codes AS a, b.codes AS b
            FROM (SELECT * FROM v WHERE {s}) q JOIN codes a ON a.id = q.id CROSS JOIN (SELECT * FROM v WHERE NOT ({s})) p JOIN codes b ON b.id = p.id), g(k, m, h) AS (VALUES {ops}),
            y AS (SELECT qid, near, k, m, h, len(list_filter(range(0, m), lambda e: a[e * {half} + 1:e * {half} + k // 2] = b[e * {half} + 1:e * {half} + k // 2])) >= 2 AS hit FROM x, g),
            z AS (SELECT k, m, h, qid, count(*) FILTER (near) AS t, count(*) FILTER (near AND hit) AS f, count(*) FILTER (hit) AS c FROM y GROUP BY ALL),
            r AS (SELECT k, m, h, avg(CASE WHEN t > 0 THEN f / t END) AS recall, avg(c) AS candidates FROM z GROUP BY k, m, h)
            SELECT '{name}' AS family, k::INTEGER AS k, m::INTEGER AS m, round(recall, 6) AS recall, round(candidates, 6) AS candidates, round(h, 6) AS hash_ops, round(candidates * {dim}, 6) AS filter_ops
            FROM r WHERE recall >= 0.9 ORDER BY h + candidates * {dim}, k, m LIMIT 1)"""
        )
    return " UNION ALL ".join(each)


add("grid_search_choice", _choice, _choice_sql())


#: The compared workloads: vectors as given, four kinds of series, n-gram counts of whole texts.
EXPERIMENTS = ("image", "user_series", "user_hours", "part_series", "digits", "proteins")


_WRITTEN: dict[tuple, str] = {}
#: Workloads that are compared at once: while the driver hashes the queries of one, tasks of the others run.
AT_ONCE = 3


def report(spark: SparkSession, sf_dir: str, names: tuple[str, ...] = EXPERIMENTS, targets: tuple[int, ...] = experiments.TARGETS) -> DataFrame:
    """The comparison: workloads x radii x families, each at its chosen scheme, with its measures and seconds. Every row whose id is
    divisible by 100 meets every other row. The report is written once a session and tables, and read by all queries about it."""
    key = (spark.sparkContext.applicationId, sf_dir, names, targets)
    if key not in _WRITTEN:
        with ThreadPoolExecutor(AT_ONCE) as pool:
            running = {}
            for workload in sorted(names, key=lambda name: -WORKLOADS[name][1]):  # the longest vectors, which take longest, first
                q, p = searched(spark, sf_dir, workload, pack=True)
                running[workload] = pool.submit(experiments.compare, q, p, workload, {name: compared(workload, name, scheme="pairing") for name in COMPARED}, targets)
            out = reduce(DataFrame.unionAll, [running[workload].result() for workload in names])
        path = fresh_path(spark, "report")
        out.coalesce(1).write.parquet(path)
        _WRITTEN[key] = path
    return spark.read.parquet(_WRITTEN[key])


def _comparison(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The report with the improvement of each family over dense hashing, in query seconds and in operations."""
    rows = report(spark, sf_dir)
    dense = rows.where("family = 'dense'").select("workload", "target", F.col("query_s").alias("dense_s"), F.col("ops").alias("dense_ops"), F.col("encode_s").alias("dense_encode_s"))
    both = rows.join(dense, ["workload", "target"], "left")
    return both.select(
        *rows.columns,
        (100 * (1 - F.col("query_s") / F.col("dense_s"))).alias("improvement_percent"),
        (100 * (1 - F.col("ops") / F.col("dense_ops"))).alias("ops_improvement_percent"),
        (F.col("dense_encode_s") / F.col("encode_s")).alias("encode_speedup"),
    )


add("run_comparison", _comparison)
add("report_improvement", lambda spark, sf_dir: metrics.improvement(report(spark, sf_dir), "dense", "query_s").select("workload", "family", "target", "query_s", "improvement_percent"))
add("recall_gap", lambda spark, sf_dir: metrics.recall_gap(report(spark, sf_dir)))


def _time_breakdown(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Shares of the query seconds, and of the operations, that go into hashing, probing and measuring candidates."""
    shares = [F.avg(F.col(f"{part}_s") / F.col("query_s")).alias(f"{part}_share") for part in ("encode", "probe", "filter")]
    return report(spark, sf_dir).groupBy("workload", "family").agg(*shares, F.avg(F.col("hash_ops") / F.col("ops")).alias("hash_ops_share"))


add("time_breakdown", _time_breakdown)


def _summary(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The report by workload, family and both, and over all."""
    means = [F.avg(c).alias(c) for c in ("recall", "held_recall", "candidates", "tables", "k", "query_s")]
    return report(spark, sf_dir).cube("workload", "family").agg(F.grouping_id().alias("level"), *means)


add("report_summary", _summary)


def timed(spark: SparkSession, sf_dir: str, names: tuple[str, ...] = ("user_series", "digits", "proteins")) -> DataFrame:
    """Wall time of whole searches that hash the points as well, with each family's choice at the first radius. Vectors are written
    beforehand, packed, as the report's are."""
    rows = []
    for workload in names:
        chosen = report(spark, sf_dir).where((F.col("workload") == workload) & (F.col("target") == 10)).collect()
        q, p = searched(spark, sf_dir, workload, pack=True)
        params = {c["family"]: compared(workload, c["family"], scheme="pairing", k=c["k"], m=c["m"]).with_(radius=c["radius"]) for c in chosen}
        took = {name: [] for name in params}
        for _ in range(3):
            for name, own in sorted(params.items()):
                took[name].append((metrics.seconds(encode(p, own), 1), metrics.seconds(search.broadcast_scan(q, p, own, own.radius), 1)))
        rows += [(workload, c["family"], c["k"], c["m"], c["recall"], *(sorted(t[i] for t in took[c["family"]])[1] for i in range(2))) for c in chosen]
    return spark.createDataFrame(rows, "workload string, family string, k int, m int, recall double, encode_s double, search_s double")


add("timed_search", timed)
add("perturbed_sign_codes", lambda spark, sf_dir: encode(vectors(spark, sf_dir, "image"), LshParams(family="sign_double_hadamard", dim=64, k=8, tables=4, perturb=0.01)).select("id", F.array_join("codes", ",").alias("codes")))
add("explain_choice", lambda spark, sf_dir: tuning.explain_choice(*parts(spark, sf_dir, "image"), compared("image", "double", scheme="pairing")))


def _neighbors(spark: SparkSession, sf_dir: str) -> DataFrame:
    q, p = parts(spark, sf_dir, "image")
    rows = None
    for radius in (1.2, 1.25, 1.3):
        one = metrics.neighbors_at_radius(search.brute_force(q, p, radius, 64), q).select(F.lit(radius).alias("radius"), F.round("mean_neighbors", 4).alias("mean_neighbors"))
        rows = one if rows is None else rows.unionAll(one)
    return rows


_S = duck.SPLITS["image"]
add(
    "neighbors_at_radius",
    _neighbors,
    f"WITH v AS MATERIALIZED ({duck.VECTORS['image']}), d AS (SELECT q.id AS qid, {duck.DIST} AS d FROM (SELECT * FROM v WHERE {_S}) q CROSS JOIN (SELECT * FROM v WHERE NOT ({_S})) p) SELECT r::DOUBLE AS radius, round(count(*) FILTER (d <= r) / count(DISTINCT qid), 4) AS mean_neighbors FROM d, (VALUES (1.2::DOUBLE), (1.25::DOUBLE), (1.3::DOUBLE)) AS g(r) GROUP BY r",
)
