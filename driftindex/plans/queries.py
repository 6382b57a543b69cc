"""The registered queries: each method on a given table, beside its SQL for DuckDB where SQL can say it.

Results are rounded to a fixed number of places, so that engines that add in other orders agree.
"""

from __future__ import annotations

from collections.abc import Callable
from functools import reduce

import numpy as np
from pyspark.sql import DataFrame, SparkSession, Window, functions as F

from ..functions import vectors as V
from ..operators import accuracy
from ..operators.basis import basis_aggregate, basis_full, basis_sample, basis_stale, basis_update, basis_update_lowrank
from ..operators.cost import expected_points_column
from ..operators.gram import GramState, gram_matrix
from ..operators.index.audit import audit
from ..operators.index.build import build_index, page_capacity_column, split_size_column
from ..operators.index.change import delete, insert
from ..operators.index.incorporate import choose_level, index_hybrid, index_rebuild, index_refit
from ..operators.index.search import disk_reads, knn_index, knn_refine, knn_self, leaves_scanned, node_reads, range_index
from ..operators.knn import knn_exact, knn_parts, knn_reduced, range_exact, range_hits
from ..operators.transforms import cosine, cosine_matrix, dimension_stats, fourier, fourier_matrix, haar, keep_dims, most_varying_dims, of_basis, project, random_axes, residual_norm, wavelet, wavelet_matrix, FOUR_TAPS, LinearMap
from ..sources import datasets as D
from ..storage import written
from .workloads import WORKLOADS

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = dict(WORKLOADS)
ORACLES: dict[str, str] = {}


def query(sql: str | None = None):
    """Registers a query under its function's name, with its SQL."""

    def keep(f):
        QUERIES[f.__name__] = f
        if sql:
            ORACLES[f.__name__] = sql
        return f

    return keep


# -- SQL of the vector sets, as long rows (vec_id, pos, v) -----------------------------------------
RAW = "raw AS (SELECT vec_id, i - 1 AS pos, embedding[i]::DOUBLE AS v FROM (SELECT vec_id, embedding, unnest(range(1, 65)) AS i FROM embeddings))"
_SIGN = "(CASE WHEN bit_count(a.pos::INT & j::INT) % 2 = 0 THEN 1.0 ELSE -1.0 END)"


def _hadamard(power: str) -> str:
    return f"SELECT vec_id, j AS pos, sum({_SIGN} * pow(0.93, {power}) * v) / 8 AS v FROM raw a, (SELECT unnest(range(0, 64)) AS j) GROUP BY vec_id, j"


DECAY = f"{RAW}, decay AS ({_hadamard('a.pos')})"
DRIFT = f"{RAW}, n AS (SELECT count(*) // 8 AS eighth FROM embeddings), drift AS ({_hadamard('(CASE WHEN vec_id < (SELECT eighth FROM n) THEN (a.pos + 32) % 64 ELSE a.pos END)')})"
CHARS = """cc AS (SELECT doc_id AS vec_id, unicode(c) % 48 AS pos, count(*)::DOUBLE AS n FROM (SELECT doc_id, unnest(string_split(lower(text), '')) AS c FROM documents) WHERE c <> '' GROUP BY ALL),
chars AS (SELECT t.vec_id, t.p AS pos, coalesce(cc.n, 0) / t.total AS v FROM (SELECT vec_id, total, unnest(range(0, 48)) AS p FROM (SELECT vec_id, sum(n) AS total FROM cc GROUP BY vec_id)) t LEFT JOIN cc ON cc.vec_id = t.vec_id AND cc.pos = t.p)"""
LINES = "lines AS (SELECT ((l_orderkey * 8 + l_linenumber) * 100000 + l_partkey) * 10000 + l_suppkey AS vec_id, [l_quantity / 50, l_extendedprice / 104997.88, l_discount / 0.1, l_tax / 0.08] AS x FROM lineitem)"
#: Query vectors of a search: so many rows of the set, all where it has fewer.
QUERIES_ASKED = 2000
ASKED = "asked AS (SELECT vec_id AS query_id FROM embeddings ORDER BY md5('q' || vec_id), vec_id LIMIT {n})"


PAIRS = "pairs AS (SELECT q.vec_id AS query_id, r.vec_id, {distance} AS dist FROM (SELECT vec_id, embedding::DOUBLE[] AS e FROM embeddings WHERE vec_id IN (SELECT query_id FROM asked)) q, (SELECT vec_id, embedding::DOUBLE[] AS e FROM embeddings) r)"
LIST_L2 = "list_distance(q.e, r.e)"
NUMBERS = "SELECT query_id, rank, vec_id, round(dist, 6) AS dist FROM (SELECT *, row_number() OVER (PARTITION BY query_id ORDER BY dist, vec_id)::INT AS rank FROM pairs {where}) WHERE rank <= {m}"


def _nearest_sql(n: int, m: int, distance: str = LIST_L2, where: str = "") -> str:
    return f"WITH {ASKED.format(n=n)}, {PAIRS.format(distance=distance)} {NUMBERS.format(m=m, where=where)}"


def _raw_trial(spark: SparkSession, sf_dir: str, n: int = QUERIES_ASKED) -> tuple[DataFrame, DataFrame]:
    df = D.vec_raw(spark, sf_dir)
    return df, D.sample_queries(df, n)


def _long(df: DataFrame, vec: str = "vec", places: int = 6) -> DataFrame:
    return df.select("vec_id", F.posexplode(vec).alias("pos", "v")).select("vec_id", F.col("pos").cast("int").alias("pos"), (F.round("v", places) + 0.0).alias("v"))


def _rounded(found: DataFrame) -> DataFrame:
    return found.select("query_id", F.col("rank").cast("int").alias("rank"), "vec_id", F.round("dist", 6).alias("dist"))


# -- second moments and bases ----------------------------------------------------------------------
@query(f"WITH {LINES} SELECT (i - 1)::INT AS i, (j - 1)::INT AS j, round(sum(x[i] * x[j]), 4) AS value FROM lines, (SELECT unnest(range(1, 5)) AS i), (SELECT unnest(range(1, 5)) AS j) WHERE i <= j GROUP BY i, j")
def gram_matrix_lines(spark, sf_dir):
    """The Gram matrix of all line items from block products."""
    gram = GramState.from_df(D.line_num4(spark, sf_dir)).gram
    return spark.createDataFrame([(i, j, round(float(gram[i, j]), 4)) for i in range(4) for j in range(i, 4)], "i int, j int, value double")


@query(f"WITH {LINES} SELECT (i - 1)::INT AS i, (j - 1)::INT AS j, round(sum(x[i] * x[j]), 4) AS value FROM lines, (SELECT unnest(range(1, 5)) AS i), (SELECT unnest(range(1, 5)) AS j) WHERE i <= j GROUP BY i, j")
def gram_matrix_native(spark, sf_dir):
    """The same in SQL operators only."""
    return gram_matrix(D.line_num4(spark, sf_dir)).select(F.col("i").cast("int").alias("i"), F.col("j").cast("int").alias("j"), F.round("value", 4).alias("value"))


@query(f"WITH {DECAY} SELECT round(sum(v * v), 6) AS trace, round(sum(v * v), 6) AS energy, count(DISTINCT vec_id) AS n FROM decay")
def gram_trace_equals_energy(spark, sf_dir):
    df = D.vec_decay(spark, sf_dir)
    state = GramState.from_df(df)
    energy = df.select(F.aggregate("vec", F.lit(0.0), lambda s, x: s + x * x).alias("e")).agg(F.sum("e").alias("energy"))
    return energy.select(F.lit(round(float(np.trace(state.gram)), 6)).alias("trace"), F.round("energy", 6).alias("energy"), F.lit(state.cnt).cast("long").alias("n"))


@query(
    f"""WITH {LINES}, g AS (SELECT sum(x[1] * x[1]) AS a, sum(x[1] * x[2]) AS b, sum(x[2] * x[2]) AS c FROM lines),
e AS (SELECT *, (a + c) / 2 + sqrt(pow((a - c) / 2, 2) + b * b) AS l1, (a + c) / 2 - sqrt(pow((a - c) / 2, 2) + b * b) AS l2 FROM g)
SELECT round(l1, 4) AS lambda1, round(l2, 4) AS lambda2, round(b / sqrt(b * b + (l1 - a) * (l1 - a)), 6) AS x1, round((l1 - a) / sqrt(b * b + (l1 - a) * (l1 - a)), 6) AS y1 FROM e"""
)
def basis_2x2_closed_form(spark, sf_dir):
    """The basis of two measures of every line item, against the closed form."""
    b = basis_full(D.line_pair(spark, sf_dir))
    x, y = b.axes[:, 0]
    return spark.createDataFrame([(round(float(b.eigenvalues[0]), 4), round(float(b.eigenvalues[1]), 4), round(float(x), 6), round(float(y), 6))], "lambda1 double, lambda2 double, x1 double, y1 double")


@query(
    f"""WITH RECURSIVE {DECAY}, rows_ AS (SELECT vec_id, list(v ORDER BY pos) AS x FROM decay GROUP BY vec_id),
g AS (SELECT i, list(s ORDER BY j) AS r FROM (SELECT i, j, sum(x[i] * x[j]) AS s FROM rows_, (SELECT unnest(range(1, 65)) AS i), (SELECT unnest(range(1, 65)) AS j) GROUP BY i, j) GROUP BY i),
m AS (SELECT list(r ORDER BY i) AS m FROM g),
p AS (SELECT 0 AS n, list_transform(range(64), lambda k: 1.0::DOUBLE + k / 100.0) AS x UNION ALL
  SELECT n + 1, list_transform(y, lambda k: k / sqrt(list_dot_product(y, y))) FROM (SELECT n, list_transform(m.m, lambda r: list_dot_product(r, p.x)) AS y FROM p, m WHERE n < 160)),
f AS (SELECT x FROM p WHERE n = 160), s AS (SELECT x, list_transform(x, lambda k: abs(round(k, 12))) AS a FROM f),
t AS (SELECT x, CASE WHEN x[list_position(a, list_max(a))] < 0 THEN -1 ELSE 1 END AS sign FROM s)
SELECT (i - 1)::INT AS pos, round(sign * x[i], 4) + 0.0 AS v FROM t, (SELECT unnest(range(1, 65)) AS i)"""
)
def dominant_axis_power(spark, sf_dir):
    """The first axis, against power iteration in SQL."""
    axis = basis_full(D.vec_decay(spark, sf_dir)).axes[:, 0]
    return spark.createDataFrame([(i, round(float(v), 4) + 0.0) for i, v in enumerate(axis)], "pos int, v double")


@query("SELECT 0::BIGINT AS mismatches")
def basis_update_equals_full(spark, sf_dir):
    """Adding and subtracting states gives the basis of the rows left."""
    df = written(D.vec_drift(spark, sf_dir), "vectors")
    first, later, gone = df.where("vec_id % 3 = 0"), df.where("vec_id % 3 <> 0"), df.where("vec_id % 10 = 3")
    updated, _ = basis_update(GramState.from_df(first), later, gone)
    direct = basis_full(df.where("vec_id % 10 <> 3"))
    bad = int((~np.isclose(updated.eigenvalues, direct.eigenvalues, rtol=1e-8)).sum()) + (updated.n_points != direct.n_points)
    return spark.createDataFrame([(bad,)], "mismatches long")


@query(f"WITH {DECAY} SELECT round(sum(v * v), 6) AS before, round(sum(v * v), 6) AS after FROM decay")
def projected_energy_invariance(spark, sf_dir):
    """A rotation keeps the energy."""
    df = written(D.vec_decay(spark, sf_dir), "vectors")
    z = project(df, of_basis(basis_full(df), 64))
    sq = lambda c: F.round(F.sum(F.aggregate(c, F.lit(0.0), lambda s, x: s + x * x)), 6)
    return z.agg(sq("vec").alias("before"), sq("z").alias("after"))


def _axes(basis, k: int = 12):
    return [(basis.source, i, basis.n_points, basis.rank, round(float(v), 6), round(basis.explained(i + 1), 6)) for i, v in enumerate(basis.eigenvalues[:k])]


_AXES = "source string, axis int, points long, rank int, eigenvalue double, explained double"


@query()
def basis_all_methods(spark, sf_dir):
    """Leading eigenvalues of every way to compute a basis of the drifting set."""
    df = written(D.vec_drift(spark, sf_dir), "vectors")
    stale = basis_stale(df)
    index = build_index(df, of_basis(stale, 8), 8, 8)
    n = df.count()
    low = basis_update_lowrank(basis_full(df.where(F.col("vec_id") < n // 2)), df.where(F.col("vec_id") >= n // 2), 32)
    found = [basis_full(df), basis_full(df, center=True), stale, basis_aggregate(index), basis_aggregate(index, weight="sqrt_count"), basis_aggregate(index, 2), basis_aggregate(index, 0), basis_sample(df, 63), low]
    return spark.createDataFrame([r for b in found for r in _axes(b)], _AXES)


@query()
def basis_angles(spark, sf_dir):
    """Principal angles, in degrees, between the first axes of the full basis and of the others."""
    df = written(D.vec_drift(spark, sf_dir), "vectors")
    full, stale = basis_full(df), basis_stale(df)
    index = build_index(df, of_basis(stale, 8), 8)
    rows = [(b.source, i, round(float(np.degrees(a)), 4)) for b in (stale, basis_aggregate(index)) for i, a in enumerate(full.principal_angles(b, 8))]
    return spark.createDataFrame(rows, "source string, place int, degrees double")


@query("SELECT label::INT AS label, (i - 1)::INT AS pos, round(avg(embedding[i]::DOUBLE), 6) + 0.0 AS v FROM embeddings, (SELECT unnest(range(1, 65)) AS i) GROUP BY label, i")
def label_centroids(spark, sf_dir):
    """Centroids of the given classes."""
    rows = D.read(spark, sf_dir, "embeddings").select("label", F.posexplode(F.col("embedding").cast("array<double>")).alias("pos", "v"))
    return rows.groupBy(F.col("label").cast("int").alias("label"), F.col("pos").cast("int").alias("pos")).agg((F.round(F.avg("v"), 6) + 0.0).alias("v"))


# -- vector sets -----------------------------------------------------------------------------------
@query(f"WITH {DECAY} SELECT vec_id, pos::INT AS pos, round(v, 6) + 0.0 AS v FROM decay")
def hadamard_embedding(spark, sf_dir):
    return _long(D.vec_decay(spark, sf_dir))


@query(f"WITH {DRIFT} SELECT vec_id < (SELECT eighth FROM n) AS early, count(DISTINCT vec_id) AS n, round(sum(v * v), 6) AS energy FROM drift GROUP BY early")
def drift_split_energy(spark, sf_dir):
    df = D.vec_drift(spark, sf_dir)
    n = df.count()
    return df.groupBy((F.col("vec_id") < n // 8).alias("early")).agg(F.count(F.lit(1)).alias("n"), F.round(F.sum(F.aggregate("vec", F.lit(0.0), lambda s, x: s + x * x)), 6).alias("energy"))


@query(
    """WITH t AS (SELECT doc_id AS vec_id, unnest(regexp_extract_all(lower(text), '[^\\s]+')) AS token FROM documents),
b AS (SELECT vec_id, ('0x' || substr(md5(token), 1, 2))::INT AS pos, count(*) AS n FROM t GROUP BY ALL)
SELECT vec_id, pos, round(n / sum(n) OVER (PARTITION BY vec_id), 9) AS v FROM b"""
)
def doc_hist256_rows(spark, sf_dir):
    return _long(D.doc_hist256(spark, sf_dir), places=9).where("v > 0")


@query(f"WITH {CHARS} SELECT vec_id, pos::INT AS pos, round(v, 9) AS v FROM chars WHERE v > 0")
def doc_char48_rows(spark, sf_dir):
    return _long(D.doc_char48(spark, sf_dir), places=9).where("v > 0")


@query(f"WITH {RAW}, n AS (SELECT count(*) // 8 AS eighth FROM embeddings) SELECT vec_id, pos::INT AS pos, round(v * (CASE WHEN vec_id < (SELECT eighth FROM n) THEN 1 ELSE pow(0.5, pos // 20) END), 6) + 0.0 AS v FROM raw")
def synthetic_rows(spark, sf_dir):
    """The embeddings with the spread of the synthetic set: the first eighth as they are, the others halved every 20 coordinates."""
    df = D.vec_raw(spark, sf_dir)
    return _long(D.halved(df, df.count() // 8))


@query("SELECT user_id AS vec_id, (list_position(['click', 'error', 'purchase', 'signup', 'view'], event_type) - 1) * 24 + hour(ts) AS pos, count(*)::DOUBLE AS v FROM events GROUP BY ALL")
def user_activity_rows(spark, sf_dir):
    return _long(D.user_activity(D.read(spark, sf_dir, "events"))).where("v > 0").select("vec_id", F.col("pos").cast("long").alias("pos"), "v")


# -- transforms ------------------------------------------------------------------------------------
def _fourier_sql(values: str) -> str:
    t = "2 * pi() * f * r.pos / 64"
    return f"""{values}, f AS (SELECT p AS pos, (p + 1) // 2 AS f, p % 2 = 1 AS even FROM (SELECT unnest(range(0, 64)) AS p)),
coef AS (SELECT vec_id, f.pos, sum(v * CASE WHEN f.pos = 0 THEN 0.125 WHEN f.pos = 63 THEN (CASE WHEN r.pos % 2 = 0 THEN 0.125 ELSE -0.125 END)
  WHEN even THEN sqrt(2.0) / 8 * cos({t}) ELSE -sqrt(2.0) / 8 * sin({t}) END) AS v FROM {{rows}} r, f GROUP BY vec_id, f.pos)"""


@query(f"WITH {_fourier_sql(RAW).format(rows='raw')} SELECT vec_id, pos::INT AS pos, round(v, 5) + 0.0 AS v FROM coef")
def fourier_coefficients(spark, sf_dir):
    return _long(project(D.vec_raw(spark, sf_dir), LinearMap(fourier_matrix(64), "fourier")), "z", 5)


def _picked(matrix: np.ndarray, to: LinearMap) -> list[tuple[int]]:
    """The positions that a map kept of a full matrix."""
    return [(int(np.flatnonzero((np.abs(matrix - column[:, None]) < 1e-12).all(0))[0]),) for column in to.matrix.T]


def _top_sql(values: str, rows: str, measure: str, k: int) -> str:
    return f"WITH {values} SELECT pos::INT AS pos FROM (SELECT pos, {measure} AS s FROM {rows} GROUP BY pos ORDER BY s DESC, pos LIMIT {k})"


@query(_top_sql(_fourier_sql(DECAY).format(rows="decay"), "coef", "round(var_pop(v), 12)", 12))
def fourier_variance_dims(spark, sf_dir):
    return spark.createDataFrame(_picked(fourier_matrix(64), fourier(D.vec_decay(spark, sf_dir), 12)), "pos int")


@query(_top_sql(_fourier_sql(DECAY).format(rows="decay"), "coef", "round(avg(v * v), 12)", 12))
def fourier_energy_dims(spark, sf_dir):
    return spark.createDataFrame(_picked(fourier_matrix(64), fourier(D.vec_decay(spark, sf_dir), 12, "energy")), "pos int")


@query(f"WITH {RAW} SELECT vec_id, f::INT AS pos, round(sum(v * CASE WHEN f = 0 THEN 0.125 ELSE sqrt(2.0 / 64) * cos(pi() * (2 * pos + 1) * f / 128) END), 5) + 0.0 AS v FROM raw, (SELECT unnest(range(0, 64)) AS f) GROUP BY vec_id, f")
def cosine_coefficients(spark, sf_dir):
    return _long(project(D.vec_raw(spark, sf_dir), LinearMap(cosine_matrix(64), "cosine")), "z", 5)


@query(
    f"""WITH {RAW}, h AS (SELECT p, CASE WHEN p = 0 THEN 64 ELSE 64 >> (floor(log2(p + 0.5)))::INT END AS len, CASE WHEN p = 0 THEN 0 ELSE p - (1 << (floor(log2(p + 0.5)))::INT) END AS place FROM (SELECT unnest(range(0, 64)) AS p))
SELECT vec_id, p::INT AS pos, round(sum(v * CASE WHEN p = 0 THEN 0.125 WHEN pos // len <> place THEN 0 WHEN pos % len < len // 2 THEN 1 / sqrt(len) ELSE -1 / sqrt(len) END), 5) + 0.0 AS v FROM raw, h GROUP BY vec_id, p"""
)
def haar_coefficients(spark, sf_dir):
    return _long(project(D.vec_raw(spark, sf_dir), LinearMap(wavelet_matrix(64), "haar")), "z", 5)


@query(_top_sql(CHARS, "chars", "round(var_pop(v), 12)", 12))
def most_varying_dims_chars(spark, sf_dir):
    to = most_varying_dims(D.doc_char48(spark, sf_dir), 12)
    return spark.createDataFrame([(int(r),) for r in to.matrix.argmax(0)], "pos int")


@query(f"WITH {CHARS} SELECT pos::INT AS pos, round(var_pop(v), 9) AS variance, round(avg(v * v), 9) AS energy FROM chars GROUP BY pos")
def dimension_statistics(spark, sf_dir):
    return dimension_stats(D.doc_char48(spark, sf_dir)).select(F.col("pos").cast("int").alias("pos"), F.round("variance", 9).alias("variance"), F.round("energy", 9).alias("energy"))


@query(f"WITH {RAW} SELECT vec_id, round(sqrt(sum(CASE WHEN pos >= 12 THEN v * v ELSE 0 END)), 6) AS residual FROM raw GROUP BY vec_id")
def residual_of_kept_axes(spark, sf_dir):
    return residual_norm(D.vec_raw(spark, sf_dir), keep_dims(list(range(12)), 64)).select("vec_id", F.round("residual", 6).alias("residual"))


@query("SELECT 0::BIGINT AS mismatches, count(*) AS n FROM embeddings")
def native_projection_equals_blocks(spark, sf_dir):
    df = D.vec_raw(spark, sf_dir)
    to = random_axes(64, 6)
    both = project(project(df, to, out="a"), to, out="b", impl="native")
    far = F.aggregate(F.zip_with("a", "b", lambda x, y: F.abs(x - y)), F.lit(0.0), lambda s, x: s + x) > 1e-9
    return both.agg(F.sum(far.cast("long")).alias("mismatches"), F.count(F.lit(1)).alias("n"))


@query()
def transform_precision(spark, sf_dir):
    """Every transform at the same number of coordinates."""
    from .workloads import Trial

    trial = Trial(D.doc_char48(spark, sf_dir))
    maps = [of_basis(basis_full(trial.df), 12), of_basis(basis_full(trial.df, center=True), 12), most_varying_dims(trial.df, 12), *(f(trial.df, 12, p) for f in (fourier, cosine, haar) for p in ("variance", "energy", "first")), wavelet(trial.df, FOUR_TAPS, 12), random_axes(48, 12)]
    return spark.createDataFrame([(to.name, i, trial.precision(to)) for i, to in enumerate(maps)], "name string, place int, precision double")


# -- search ----------------------------------------------------------------------------------------
@query(_nearest_sql(QUERIES_ASKED, 21))
def knn_exact_l2(spark, sf_dir):
    df, queries = _raw_trial(spark, sf_dir)
    return _rounded(knn_exact(df, queries, 21))


@query(_nearest_sql(QUERIES_ASKED, 5))
def knn_exact_native(spark, sf_dir):
    df, queries = _raw_trial(spark, sf_dir)
    return _rounded(knn_exact(df, queries, 5, impl="native"))


@query(_nearest_sql(QUERIES_ASKED, 21, where="WHERE query_id <> vec_id"))
def knn_exact_excluding_self(spark, sf_dir):
    df, queries = _raw_trial(spark, sf_dir)
    return _rounded(knn_exact(df, queries, 21, exclude_self=True))


@query(_nearest_sql(QUERIES_ASKED, 10, "list_sum(list_transform(list_zip(q.e, r.e), lambda p: abs(p[1] - p[2])))"))
def knn_exact_l1(spark, sf_dir):
    df, queries = _raw_trial(spark, sf_dir)
    return _rounded(knn_exact(df, queries, 10, metric="l1"))


@query(_nearest_sql(QUERIES_ASKED, 10, "1 - list_cosine_similarity(q.e, r.e)", "WHERE query_id <> vec_id"))
def knn_exact_cosine(spark, sf_dir):
    df, queries = _raw_trial(spark, sf_dir)
    return _rounded(knn_exact(df, queries, 10, metric="cosine", exclude_self=True))


@query(_nearest_sql(QUERIES_ASKED, 21))
def knn_full_rank_index(spark, sf_dir):
    """With all axes kept an index answers exactly, whatever the rotation."""
    df, queries = _raw_trial(spark, sf_dir)
    df = written(df, "vectors")
    return _rounded(knn_index(build_index(df, of_basis(basis_full(df), 64), 16), queries, 21))


@query(_nearest_sql(QUERIES_ASKED, 21))
def knn_refine_exact(spark, sf_dir):
    """Few axes, exact answers: the reduced distance bounds the full one."""
    df, queries = _raw_trial(spark, sf_dir)
    df = written(df, "vectors")
    return _rounded(knn_refine(build_index(df, of_basis(basis_full(df), 8), 16), queries, 21))


_FOUR = "sqrt(list_sum(list_transform([1, 2, 3, 4], lambda i: (q.e[i] - r.e[i]) * (q.e[i] - r.e[i]))))"


@query(_nearest_sql(QUERIES_ASKED, 21, _FOUR))
def knn_raw_axes_index(spark, sf_dir):
    """An index on four given coordinates."""
    df, queries = _raw_trial(spark, sf_dir)
    return _rounded(knn_index(build_index(df, keep_dims([0, 1, 2, 3], 64), 8), queries, 21))


@query(_nearest_sql(1_000_000_000, 5, _FOUR, "WHERE query_id <> vec_id"))
def knn_self_join(spark, sf_dir):
    """The five nearest others of every object in four coordinates, through the index."""
    df = written(D.vec_raw(spark, sf_dir), "vectors")
    return _rounded(knn_self(build_index(df, keep_dims([0, 1, 2, 3], 64), 8), 5))


_FORM = "(2.0 + 0.5 * (i % 2))"


@query(_nearest_sql(QUERIES_ASKED, 10, f"sqrt(list_sum(list_transform(range(1, 65), lambda i: {_FORM} * (q.e[i] - r.e[i]) * (q.e[i] - r.e[i]))))"))
def knn_exact_quadratic(spark, sf_dir):
    """A quadratic form as the distance: here one that weighs the coordinates."""
    df, queries = _raw_trial(spark, sf_dir)
    return _rounded(knn_exact(df, queries, 10, metric="quadratic", form=np.diag([2.0 + 0.5 * (i % 2) for i in range(1, 65)])))


@query(f"WITH {ASKED.format(n=QUERIES_ASKED)}, {PAIRS.format(distance=LIST_L2)} SELECT query_id, vec_id, round(dist, 6) AS dist FROM pairs WHERE dist <= 1.2")
def range_exact_rows(spark, sf_dir):
    df, queries = _raw_trial(spark, sf_dir)
    return range_exact(df, queries, 1.2).select("query_id", "vec_id", F.round("dist", 6).alias("dist"))


@query(f"WITH {ASKED.format(n=QUERIES_ASKED)}, {PAIRS.format(distance=_FOUR)} SELECT query_id, vec_id, round(dist, 6) AS dist FROM pairs WHERE dist <= 0.12")
def range_index_raw_axes(spark, sf_dir):
    df, queries = _raw_trial(spark, sf_dir)
    return range_index(build_index(df, keep_dims([0, 1, 2, 3], 64), 8), queries, 0.12).select("query_id", "vec_id", F.round("dist", 6).alias("dist"))


@query(
    f"""WITH {ASKED.format(n=QUERIES_ASKED)}, pairs AS (SELECT q.vec_id AS query_id, r.vec_id, list_distance(q.embedding::DOUBLE[], r.embedding::DOUBLE[]) AS dist FROM embeddings q JOIN asked ON query_id = q.vec_id, embeddings r, labels l, documents d
WHERE r.vec_id = d.doc_id AND d.doc_id = l.doc_id AND l.quality = 1 AND d.lang = 'en') {NUMBERS.format(m=5, where='')}"""
)
def filtered_knn_quality(spark, sf_dir):
    """Neighbours among the objects whose document is English and rated good: the filter comes first."""
    df, queries = _raw_trial(spark, sf_dir)
    good = D.read(spark, sf_dir, "documents").where("lang = 'en'").join(D.read(spark, sf_dir, "labels").where("quality = 1"), "doc_id").select(F.col("doc_id").alias("vec_id"))
    return _rounded(knn_exact(df.join(good, "vec_id", "left_semi"), queries, 5))


def _both_sql(n: int, m: int, reduced: str, where: str = "") -> str:
    rank = lambda name: f"{name} AS (SELECT * FROM (SELECT query_id, vec_id, row_number() OVER (PARTITION BY query_id ORDER BY {name}_d, vec_id) AS r FROM pairs) WHERE r <= {m})"
    pairs = PAIRS.format(distance=f"{LIST_L2} AS whole_d, {reduced}").replace(" AS dist", " AS less_d")
    return f"WITH {ASKED.format(n=n)}, {pairs}, {rank('whole')}, {rank('less')}"


_TWELVE = "sqrt(list_sum(list_transform(range(1, 13), lambda i: (q.e[i] - r.e[i]) * (q.e[i] - r.e[i]))))"


def _twelve(spark, sf_dir, n=QUERIES_ASKED, m=21):
    df, queries = _raw_trial(spark, sf_dir, n)
    return knn_exact(df, queries, m), knn_reduced(df, queries, keep_dims(list(range(12)), 64), m)


@query(_both_sql(QUERIES_ASKED, 21, _TWELVE) + " SELECT query_id, round(count(whole.vec_id) / count(*), 6) AS precision FROM less LEFT JOIN whole USING (query_id, vec_id) GROUP BY query_id")
def precision_raw_axes(spark, sf_dir):
    exact, less = _twelve(spark, sf_dir)
    return accuracy.precision_per_query(exact, less).select("query_id", F.round("precision", 6).alias("precision"))


@query(
    _both_sql(QUERIES_ASKED, 21, _TWELVE)
    + """ SELECT m::INT AS m, round((SELECT count(*) FROM less JOIN whole USING (query_id, vec_id) WHERE less.r <= m AND whole.r <= m) / (SELECT count(*) FROM less WHERE r <= m), 6) AS precision FROM (SELECT unnest([1, 6, 11, 16, 21]) AS m)"""
)
def precision_by_m_raw_axes(spark, sf_dir):
    exact, less = _twelve(spark, sf_dir)
    return accuracy.precision_by_m(exact, less, [1, 6, 11, 16, 21]).select("m", F.round("precision", 6).alias("precision"))


@query(
    f"""WITH {ASKED.format(n=QUERIES_ASKED)}, {PAIRS.format(distance=f"{LIST_L2} AS whole_d, {_TWELVE}").replace(" AS dist", " AS less_d")}
SELECT query_id, round(count(*) FILTER (WHERE less_d <= 1.2 AND whole_d <= 1.2) / count(*) FILTER (WHERE whole_d <= 1.2), 6) AS recall FROM pairs GROUP BY query_id"""
)
def recall_range(spark, sf_dir):
    """Reduced distances never exceed full ones, so a range search in fewer axes finds everything."""
    df, queries = _raw_trial(spark, sf_dir)
    counts = range_hits(df, queries, keep_dims(list(range(12)), 64), 1.2).where("size > 0")
    return counts.select("query_id", F.round(F.col("hits") / F.col("size"), 6).alias("recall"))


@query(_both_sql(QUERIES_ASKED, 21, _TWELVE) + " SELECT query_id, vec_id FROM whole EXCEPT SELECT query_id, vec_id FROM less")
def missed_neighbours(spark, sf_dir):
    exact, less = _twelve(spark, sf_dir)
    return exact.select("query_id", "vec_id").exceptAll(less.select("query_id", "vec_id"))


@query(_both_sql(QUERIES_ASKED, 21, _TWELVE) + " SELECT query_id, vec_id FROM whole INTERSECT SELECT query_id, vec_id FROM less")
def neighbour_overlap(spark, sf_dir):
    exact, less = _twelve(spark, sf_dir)
    return exact.select("query_id", "vec_id").intersect(less.select("query_id", "vec_id"))


@query("SELECT * FROM (VALUES ('x', 0.5), ('y', 0.5), ('axis', 1.0)) t(coordinate, precision)")
def five_points_precision(spark, sf_dir):
    """Neighbours of the first point kept by each coordinate and by the rotated axis."""
    rows = WORKLOADS["w10_five_points"](spark, sf_dir).where("point = 'A'")
    return rows.select("coordinate", F.col("precision").cast("decimal(2,1)").alias("precision"))


# -- index -----------------------------------------------------------------------------------------
@query("SELECT user_id, k::INT AS k, (8192 // (4 * k + 20))::INT AS capacity FROM (SELECT user_id, count(DISTINCT list_position(['click', 'error', 'purchase', 'signup', 'view'], event_type) * 24 + hour(ts)) AS k FROM events GROUP BY user_id)")
def page_capacity_table(spark, sf_dir):
    """Entries that fit a page if they have as many coordinates as a user's activity uses."""
    used = D.user_activity(D.read(spark, sf_dir, "events")).select(F.col("vec_id").alias("user_id"), F.size(F.filter("vec", lambda v: v > 0)).alias("k"))
    return used.select("user_id", "k", page_capacity_column(F.col("k")).alias("capacity"))


@query("SELECT n, b, CASE WHEN n <= 2 * b THEN n // 2 ELSE (b * floor(n / (2.0 * b) + 0.5))::BIGINT END AS m FROM (SELECT DISTINCT n FROM (SELECT count(*) AS n FROM lineitem GROUP BY l_partkey UNION ALL SELECT count(*) FROM lineitem GROUP BY l_suppkey)), (SELECT unnest(range(2, 61)) AS b)")
def split_size_table(spark, sf_dir):
    """Where sets as large as those of a part's or a supplier's line items are split, by page capacity."""
    items = D.read(spark, sf_dir, "lineitem")
    sizes = [items.groupBy(key).agg(F.count(F.lit(1)).alias("n")).select("n") for key in ("l_partkey", "l_suppkey")]
    n, b = sizes[0].unionByName(sizes[1]).distinct(), spark.range(2, 61).withColumnRenamed("id", "b")
    return n.crossJoin(F.broadcast(b)).select("n", "b", split_size_column(F.col("n"), F.col("b")).alias("m"))  # a table of parameters


@query("SELECT l_suppkey AS supplier, k::INT AS k, n, ceil(n / (0.8::DOUBLE * (8192 // (4 * k + 20))))::BIGINT AS points FROM (SELECT l_suppkey, count(*) AS n FROM lineitem GROUP BY l_suppkey), (SELECT unnest([8, 12, 16, 20]) AS k)")
def expected_points_table(spark, sf_dir):
    """Leaf pages to expect of an index over each supplier's line items."""
    sizes = D.read(spark, sf_dir, "lineitem").groupBy(F.col("l_suppkey").alias("supplier")).agg(F.count(F.lit(1)).alias("n"))
    return sizes.select("supplier", "n", F.explode(F.array(*(F.struct(F.lit(k).alias("k"), expected_points_column(F.col("n"), k).alias("points")) for k in (8, 12, 16, 20)))).alias("x")).select("supplier", "x.k", "n", "x.points")


def _grown(spark, sf_dir):
    df = written(D.vec_drift(spark, sf_dir), "vectors")
    n = df.count()
    index = build_index(df.where(F.col("vec_id") < n // 2), of_basis(basis_stale(df), 4), 8, 8)
    return df, insert(index, df.where(F.col("vec_id") >= n // 2))


@query("SELECT check_name AS \"check\", 0::BIGINT AS violations FROM (SELECT unnest(['entry without a leaf', 'entry outside its sphere', 'entry outside its box', 'entry in two leaves', 'leaf over capacity', 'empty leaf', 'child without a parent one level up', 'child outside its parent', 'count that is not its children''s', 'node over its fan-out', 'root that is not the top', 'node twice']) AS check_name)")
def audit_violations(spark, sf_dir):
    """An index built on half, grown by the other half, and shrunk by a tenth."""
    df, index = _grown(spark, sf_dir)
    return audit(delete(index, df.where("vec_id % 10 = 3")))


@query("SELECT 0::BIGINT AS bad_levels, count(*) AS n FROM embeddings")
def level_counts_sum(spark, sf_dir):
    """The counts of every level add up to the rows."""
    df, index = _grown(spark, sf_dir)
    n = df.count()
    sums = index.nodes.groupBy("level").agg(F.sum("cnt").alias("n"))
    return sums.agg(F.sum((F.col("n") != n).cast("long")).alias("bad_levels"), F.max("n").alias("n"))


@query("SELECT 0::BIGINT AS mismatches")
def maintained_sums_equal_scan(spark, sf_dir):
    """Centroids from the sums kept with the nodes, and from the objects."""
    _, index = _grown(spark, sf_dir)
    kept = index.centroids(1).select("node_id", F.col("vec").alias("a"))
    both = kept.join(index.centroids_by_scan(1).select("node_id", F.col("vec").alias("b")), "node_id", "full")
    return both.agg(F.sum((F.coalesce(V.vec_l1("a", "b"), F.lit(1.0)) > 1e-9).cast("long")).alias("mismatches"))


def _incorporated(spark, sf_dir, k: int = 4):
    df = written(D.vec_drift(spark, sf_dir), "vectors")
    index = build_index(df, of_basis(basis_stale(df), k), 8, 8)
    to = of_basis(basis_full(df), k)
    schemes = {"rebuild": index_rebuild(index, to), "rebuild median": index_rebuild(index, to, "median"), "refit": index_refit(index, to), "hybrid": index_hybrid(index, to), "hybrid 1": index_hybrid(index, to, 1), "hybrid root": index_hybrid(index, to, index.height)}
    return df, D.sample_queries(df, 200), to, schemes


@query("SELECT unnest(['rebuild', 'rebuild median', 'refit', 'hybrid', 'hybrid 1', 'hybrid root']) AS scheme, 0::BIGINT AS mismatches, 0::BIGINT AS violations")
def incorporation_same_answers(spark, sf_dir):
    """All schemes give the answers of a scan, and sound indexes."""
    df, queries, to, schemes = _incorporated(spark, sf_dir)
    want = written(knn_reduced(df, queries, to, 21), "want")
    out = []
    for name, index in schemes.items():
        got = knn_index(index, queries, 21).select("query_id", "rank", F.col("vec_id").alias("got"))
        bad = want.join(got, ["query_id", "rank"], "full").agg(F.sum((~F.col("vec_id").eqNullSafe(F.col("got"))).cast("long")).alias("mismatches"))
        out.append(bad.crossJoin(audit(index).agg(F.sum("violations").alias("violations"))).select(F.lit(name).alias("scheme"), "mismatches", "violations"))
    return reduce(DataFrame.unionByName, out)


@query()
def index_reads(spark, sf_dir):
    """Nodes that a query opens after each scheme, those not in the cache, and leaves of the two-step search."""
    _, queries, _, schemes = _incorporated(spark, sf_dir)
    queries, rows = written(queries, "queries"), []
    for name, index in schemes.items():
        found = written(knn_index(index, queries, 21), "found")
        mean = lambda df, c: round(df.agg(F.avg(c)).first()[0], 4)
        rows.append((name, mean(node_reads(index, queries, found), "reads"), mean(disk_reads(index, queries, found), "reads"), mean(leaves_scanned(index, queries, 21), "leaves"), choose_level(index, 4096)))
    return spark.createDataFrame(rows, "scheme string, node_reads double, disk_reads double, leaves double, level_for_4k int")


# -- feeds -----------------------------------------------------------------------------------------
@query("SELECT date_trunc('hour', ts) AS start, event_type, count(*) AS n FROM events GROUP BY ALL")
def tumbling_feature_counts(spark, sf_dir):
    from ..streaming import feed

    return feed.windowed_counts(D.read(spark, sf_dir, "events"))


@query(
    """WITH g AS (SELECT *, CASE WHEN ts - lag(ts) OVER w < INTERVAL 30 MINUTE THEN 0 ELSE 1 END AS new FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)),
s AS (SELECT *, sum(new) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS run FROM g)
SELECT user_id, min(ts) AS start, max(ts) + INTERVAL 30 MINUTE AS "end", count(*) AS n FROM s GROUP BY user_id, run"""
)
def session_counts(spark, sf_dir):
    from ..streaming import feed

    return feed.sessions(D.read(spark, sf_dir, "events"))


@query("SELECT event_type, count(*) AS n FROM events GROUP BY event_type")
def dedup_feed(spark, sf_dir):
    """A feed that brings every tenth event twice counts each once."""
    from ..streaming import feed

    events = D.read(spark, sf_dir, "events")
    twice = events.unionByName(events.where("event_id % 10 = 0"))
    return feed.deduplicated(twice).groupBy("event_type").agg(F.count(F.lit(1)).alias("n"))


@query("SELECT day, n, sum(n) OVER (ORDER BY day)::BIGINT AS so_far FROM (SELECT date_trunc('day', ts)::DATE AS day, count(*) AS n FROM events GROUP BY 1)")
def growth_checkpoints(spark, sf_dir):
    """Rows by day and so far: the running sum is over days, a bounded table."""
    days = D.read(spark, sf_dir, "events").groupBy(F.to_date("ts").alias("day")).agg(F.count(F.lit(1)).alias("n"))
    return days.select("day", "n", F.sum("n").over(Window.orderBy("day")).alias("so_far"))


@query("SELECT vec_id FROM embeddings WHERE vec_id % 10 <> 3")
def delete_antijoin(spark, sf_dir):
    df = D.vec_raw(spark, sf_dir)
    return df.join(df.where("vec_id % 10 = 3").select("vec_id"), "vec_id", "left_anti").select("vec_id")


@query("SELECT event_id, max(epoch)::INT AS epoch FROM events, (SELECT unnest(range(0, 5)) AS epoch) WHERE ts >= TIMESTAMP '2024-01-01' + epoch * INTERVAL 7 DAY GROUP BY event_id")
def asof_basis_epoch(spark, sf_dir):
    """The basis in force at each event: the latest epoch begun by then (a bounded table of epochs)."""
    epochs = spark.range(5).select(F.col("id").cast("int").alias("epoch"), F.expr("TIMESTAMP '2024-01-01' + make_interval(0, 0, 0, CAST(id * 7 AS INT))").alias("since"))
    met = D.read(spark, sf_dir, "events").select("event_id", "ts").join(F.broadcast(epochs), F.col("ts") >= F.col("since"))
    return met.groupBy("event_id").agg(F.max("epoch").alias("epoch"))


_REPORT = "SELECT lang, source, count(*) AS n, round(avg(n_chars), 6) AS mean_chars FROM documents GROUP BY {how}"


@query(_REPORT.format(how="ROLLUP (lang, source)"))
def report_rollup(spark, sf_dir):
    return D.read(spark, sf_dir, "documents").rollup("lang", "source").agg(F.count(F.lit(1)).alias("n"), F.round(F.avg("n_chars"), 6).alias("mean_chars"))


@query(_REPORT.format(how="CUBE (lang, source)"))
def report_cube(spark, sf_dir):
    return D.read(spark, sf_dir, "documents").cube("lang", "source").agg(F.count(F.lit(1)).alias("n"), F.round(F.avg("n_chars"), 6).alias("mean_chars"))


# -- reports and small sides -----------------------------------------------------------------------
@query("SELECT source, count(*) FILTER (WHERE lang = 'de') AS de, count(*) FILTER (WHERE lang = 'en') AS en, count(*) FILTER (WHERE lang = 'es') AS es, count(*) FILTER (WHERE lang = 'fr') AS fr FROM documents GROUP BY source")
def report_pivot(spark, sf_dir):
    """Counts by source and language, as a table of curves."""
    return D.read(spark, sf_dir, "documents").groupBy("source").pivot("lang", ["de", "en", "es", "fr"]).agg(F.count(F.lit(1))).na.fill(0)


@query(_nearest_sql(QUERIES_ASKED, 3))
def knn_lateral(spark, sf_dir):
    """The nearest rows of each query by a lateral join over the best that each task of one scan keeps."""
    df, queries = _raw_trial(spark, sf_dir)
    queries = written(queries, "queries")
    queries.createOrReplaceTempView("lateral_queries")
    written(knn_parts(df, queries, 3), "best").createOrReplaceTempView("lateral_best")
    found = spark.sql("SELECT q.query_id, n.vec_id, n.dist FROM lateral_queries q, LATERAL (SELECT b.vec_id, b.dist FROM lateral_best b WHERE b.query_id = q.query_id ORDER BY b.dist, b.vec_id LIMIT 3) n")
    rank = F.row_number().over(Window.partitionBy("query_id").orderBy("dist", "vec_id"))
    return _rounded(found.withColumn("rank", rank))


@query("SELECT day, n, n - lag(n) OVER (ORDER BY day) AS change, ntile(4) OVER (ORDER BY day)::INT AS quarter FROM (SELECT date_trunc('day', ts)::DATE AS day, count(*) AS n FROM events GROUP BY 1)")
def change_between_checkpoints(spark, sf_dir):
    """Change from one day to the next, and the quarter of the days it falls in (a bounded table of days)."""
    days = D.read(spark, sf_dir, "events").groupBy(F.to_date("ts").alias("day")).agg(F.count(F.lit(1)).alias("n"))
    order = Window.orderBy("day")
    return days.select("day", "n", (F.col("n") - F.lag("n").over(order)).alias("change"), F.ntile(4).over(order).alias("quarter"))


@query("SELECT start, event_type, count(*) AS n FROM (SELECT event_type, date_trunc('hour', ts) - k * INTERVAL 1 HOUR AS start FROM events, (SELECT unnest([0, 1]) AS k)) GROUP BY ALL")
def sliding_feature_counts(spark, sf_dir):
    """Two-hour windows that start every hour."""
    from ..streaming import feed

    return feed.windowed_counts(D.read(spark, sf_dir, "events"), "2 hours", "1 hour")


@query(f"WITH {CHARS} SELECT pos::INT AS pos, count(*) FILTER (WHERE v > 0) AS used FROM chars GROUP BY pos")
def bin_occupancy(spark, sf_dir):
    """How many rows use each coordinate."""
    rows = D.doc_char48(spark, sf_dir).select(F.posexplode("vec").alias("pos", "v"))
    return rows.groupBy(F.col("pos").cast("int").alias("pos")).agg(F.sum((F.col("v") > 0).cast("long")).alias("used"))


@query("SELECT n_nationkey % 5 AS slice, count(*) AS n FROM nation GROUP BY 1")
def category_slices(spark, sf_dir):
    return D.read(spark, sf_dir, "nation").groupBy((F.col("n_nationkey") % 5).alias("slice")).agg(F.count(F.lit(1)).alias("n"))


@query("SELECT 0::BIGINT AS mismatches")
def gram_merge_equals_whole(spark, sf_dir):
    """States of four slices of all line items add up to the state of one scan."""
    lines = D.line_num4(spark, sf_dir)
    parts = reduce(GramState.merge, [GramState.from_df(lines.where(F.pmod("vec_id", F.lit(4)) == i)) for i in range(4)])
    whole = GramState.from_df(lines)
    bad = int((~np.isclose(parts.gram, whole.gram, rtol=1e-9)).sum()) + (parts.cnt != whole.cnt)
    return spark.createDataFrame([(bad,)], "mismatches long")


@query("SELECT 0::BIGINT AS mismatches, (SELECT least(count(*), 2000) * 10 FROM embeddings)::BIGINT AS n")
def published_epoch_answers(spark, sf_dir):
    """An epoch written, read back, and asked the same."""
    from ..sources.tables import load_epoch, publish_epoch
    from ..storage import new_path

    df, queries = _raw_trial(spark, sf_dir)
    df = written(df, "vectors")
    index = build_index(df, keep_dims([0, 1, 2], 64), 16)
    path = new_path(spark, "epochs")
    publish_epoch(index, path)
    a = knn_index(index, queries, 10).select("query_id", "rank", "vec_id")
    b = knn_index(load_epoch(spark, path, df), queries, 10).select("query_id", "rank", F.col("vec_id").alias("again"))
    return a.join(b, ["query_id", "rank"], "full").agg(F.sum((~F.col("vec_id").eqNullSafe(F.col("again"))).cast("long")).alias("mismatches"), F.count(F.lit(1)).alias("n"))
