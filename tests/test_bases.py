import numpy as np
import pytest
from hypothesis import given, settings, strategies as st
from pyspark.sql import functions as F

from driftindex.operators import basis as B, transforms as T
from driftindex.operators.gram import GramState, gram_matrix
from driftindex.sources import datasets as D


def frame(spark, x):
    return spark.createDataFrame([(i, [float(v) for v in row]) for i, row in enumerate(x)], "vec_id long, vec array<double>")


@pytest.fixture(scope="module")
def rows():
    rng = np.random.default_rng(1)
    return rng.normal(size=(300, 8)) @ rng.normal(size=(8, 8)) + 0.5


@pytest.mark.parametrize("parts", [1, 7, 64])
def test_gram_does_not_depend_on_partitions(spark, rows, parts):
    state = GramState.from_df(frame(spark, rows).repartition(parts))
    assert state.cnt == 300
    assert np.allclose(state.gram, rows.T @ rows, rtol=1e-12) and np.allclose(state.total, rows.sum(0))


def test_gram_in_sql_equals_blocks(spark, rows):
    df = frame(spark, rows)
    gram = GramState.from_df(df).gram
    assert all(np.isclose(gram[r.i, r.j], r.value) for r in gram_matrix(df).collect())


def test_states_add_and_subtract(spark, rows):
    df = frame(spark, rows)
    whole, part = GramState.from_df(df), GramState.from_df(df.where("vec_id % 3 = 0"))
    rest = whole.minus(part)
    again = rest.merge(part)
    assert (rest.cnt, again.cnt) == (200, 300) and np.allclose(again.gram, whole.gram, rtol=1e-12)
    assert GramState.from_df(df.limit(0)).merge(whole).cnt == 300


@pytest.mark.parametrize("center", [False, True])
def test_basis_is_the_svd(spark, rows, center):
    basis = B.basis_full(frame(spark, rows), center=center)
    x = rows - rows.mean(0) if center else rows
    s, v = np.linalg.svd(x, full_matrices=False)[1:]
    assert np.allclose(basis.eigenvalues, s**2, rtol=1e-9)
    assert np.allclose(np.abs((basis.axes * v.T).sum(0)), 1, atol=1e-7)
    assert np.allclose(basis.axes.T @ basis.axes, np.eye(8), atol=1e-10)
    top = np.abs(basis.axes).argmax(0)
    assert (basis.axes[top, range(8)] > 0).all()


def test_basis_agrees_with_the_library(spark, rows):
    from pyspark.mllib.linalg.distributed import RowMatrix

    matrix = RowMatrix(spark.sparkContext.parallelize([list(map(float, r)) for r in rows], 2))
    svd = matrix.computeSVD(4)
    basis = B.basis_full(frame(spark, rows))
    assert np.allclose(svd.s.toArray() ** 2, basis.eigenvalues[:4], rtol=1e-6)
    assert np.allclose(np.abs((svd.V.toArray() * basis.axes[:, :4]).sum(0)), 1, atol=1e-6)


def test_updates_are_exact(spark, rows):
    df = frame(spark, rows)
    basis, state = B.basis_update(GramState.from_df(df.where("vec_id < 100")), df.where("vec_id >= 100"), df.where("vec_id % 10 = 3"))
    direct = B.basis_full(df.where("vec_id % 10 <> 3"))
    assert state.cnt == direct.n_points and np.allclose(basis.eigenvalues, direct.eigenvalues, rtol=1e-9)


def test_lowrank_update_is_exact_at_full_rank(spark, rows):
    df = frame(spark, rows)
    folded = B.basis_update_lowrank(B.basis_full(df.where("vec_id < 150")), df.where("vec_id >= 150"), 8)
    assert np.allclose(folded.eigenvalues, B.basis_full(df).eigenvalues, rtol=1e-8)
    assert np.allclose(folded.axes.T @ folded.axes, np.eye(8), atol=1e-9)


def test_rank_is_reported_and_required(spark):
    basis = B.basis_full(frame(spark, [[1.0, 0.0, 0.0], [0.0, 2.0, 0.0]]))
    assert basis.rank == 2
    with pytest.raises(ValueError, match="do not determine 3 axes"):
        basis.require(3)
    assert basis.require(1).notes == ["only 2 points for 1 axes"]


def test_basis_round_trip(spark, rows, tmp_path):
    from driftindex.sources.tables import read_basis, write_basis

    basis = B.basis_full(frame(spark, rows))
    write_basis(basis, spark, str(tmp_path / "bases"), 4)
    again = read_basis(spark, str(tmp_path / "bases"), 4)
    assert np.allclose(again.axes, basis.axes) and again.n_points == 300


def test_principal_angles_and_alignment(spark, rows):
    basis = B.basis_full(frame(spark, rows))
    flipped = B.Basis(-basis.axes, basis.eigenvalues, 300, 8, "flipped")
    assert np.allclose(basis.principal_angles(flipped, 3), 0, atol=1e-6)
    assert np.allclose(flipped.align(basis).axes, basis.axes)


@pytest.mark.parametrize("d", [1, 2, 5, 8, 48, 64])
def test_matrices_are_orthonormal(d):
    for m in (T.fourier_matrix(d), T.cosine_matrix(d)):
        assert np.allclose(m.T @ m, np.eye(d), atol=1e-10)
    for taps in (T.HAAR_TAPS, T.FOUR_TAPS):
        m = T.wavelet_matrix(d, taps)
        assert np.allclose(m @ m.T, np.eye(d), atol=1e-10)


def test_fourier_matches_numpy():
    x = np.random.default_rng(0).normal(size=16)
    f = np.fft.rfft(x) / 4
    want = [f[0].real, *(v for c in f[1:-1] for v in (np.sqrt(2) * c.real, np.sqrt(2) * c.imag)), f[-1].real]
    assert np.allclose(x @ T.fourier_matrix(16), want)


@settings(max_examples=25, deadline=None)
@given(st.integers(1, 12), st.integers(0, 1000))
def test_random_axes_keep_lengths(d, seed):
    to = T.random_axes(d, d, seed)
    x = np.random.default_rng(seed).normal(size=(3, d))
    assert np.allclose(np.linalg.norm(to.apply(x), axis=1), np.linalg.norm(x, axis=1))
    assert np.allclose(T.reconstruct(to.apply(x), to), x)


def test_projection_forms_agree_and_keep_columns(spark, rows):
    df = frame(spark, rows).withColumn("z_name", F.lit("k"))
    to = T.of_basis(B.basis_full(df, center=True), 3)
    a = {r.vec_id: r for r in T.project(df, to).collect()}
    b = {r.vec_id: r for r in T.project(df, to, impl="native").collect()}
    assert all(np.allclose(a[i].z, b[i].z) and a[i].z_name == "k" for i in a)
    assert T.project(df.limit(0), to).count() == 0


def test_residuals(spark, rows):
    df = frame(spark, rows)
    to = T.of_basis(B.basis_full(df), 3)
    got = {r.vec_id: r.residual for r in T.residual_norm(df, to).collect()}
    assert all(np.isclose(got[i], np.linalg.norm(rows[i] - to.matrix @ (to.matrix.T @ rows[i]))) for i in got)


def test_picks(spark, rows):
    df = frame(spark, rows)
    order = np.argsort(-rows.var(0), kind="stable")[:3]
    assert T.most_varying_dims(df, 3).matrix.argmax(0).tolist() == order.tolist()
    coef = rows @ T.fourier_matrix(8)
    top = np.argsort(-(coef**2).mean(0), kind="stable")[:3]
    assert np.allclose(T.fourier(df, 3, "energy").matrix, T.fourier_matrix(8)[:, top])
    with pytest.raises(ValueError):
        T.haar(df, 2, "best")


def test_nine_points(spark):
    nine = B.basis_full(D.points(spark, D.NINE_POINTS))
    four = B.basis_full(frame(spark, [np.mean([D.NINE_POINTS[c] for c in leaf], axis=0) for leaf in D.NINE_LEAVES]))
    assert np.allclose(nine.axes[:, 0], (0.9015, 0.4327), atol=1e-4)
    assert np.degrees(nine.principal_angles(four, 1)[0]) < 2


def test_stale_sample_and_slices(spark, rows):
    df = frame(spark, rows)
    assert B.basis_stale(df).n_points == 37 and B.basis_stale(df, rows=10).n_points == 10
    assert D.initial_slice(df.where("vec_id % 7 = 0"), rows=5).count() == 5
    assert 60 < B.basis_sample(df, 100).n_points < 140


def test_checksums_of_the_sets(spark):
    sf = "/root/testdata/sf0.01"
    decay = D.vec_decay(spark, sf).select(F.posexplode("vec").alias("j", "x"))
    assert round(decay.agg(F.sum(F.col("x") * F.col("x") * (F.col("j") + 1))).first()[0], 6) == 1893.733698
    synthetic = D.synthetic100(spark, 4000).select(F.posexplode("vec").alias("j", "x"))
    assert round(synthetic.agg(F.sum(F.col("x") * (F.col("j") + 1))).first()[0], 4) == 3108125.1495
