"""Rewrites, plans, strategies, local tensors and algorithms against numpy and by invariants."""

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F

from matplan.algorithms import als, factor
from matplan.algorithms.ridge import predict, ridge, ridge_cg, score, split
from matplan.local import CsrMatrix, DiagonalMatrix, IdentityMatrix, RowListMatrix, SparseDictVector, SparseSeqVector, SymmetricPacked, UpperTriangular, add_to_diagonal, solve_local
from matplan.matrix import Matrix, Plan, evaluate_together, local_backend
from matplan.operators import products as ops
from matplan.plans import nodes as n
from matplan.plans.measures import plan_measures
from matplan.plans.physical import Conf, choose_self_cross, fits_local_gram, same_layout, stripes_for
from matplan.plans.rewrite import RULES, order_chain, rewrite, stages
from matplan.sources import generate, io
from matplan.workloads import fixtures as fx

RNG = np.random.default_rng(0)


@pytest.fixture(scope="module")
def a(spark):
    return RNG.integers(-9, 10, (60, 5)).astype(float)


@pytest.fixture(scope="module")
def m(spark, a):
    return Matrix.from_local(spark, a)


def dense(cells, shape):
    out = np.zeros(shape)
    for r in cells.collect():
        out[r.i, r.j] = r.v
    return out


def test_golden_plans(m):
    x, y = split(m)
    assert [(s, k) for s, _, k in stages((x.T @ x).node)] == [("before", 6), ("R1", 5), ("R1+R2", 3)]
    assert [(s, k) for s, _, k in stages((x.T @ y).node)] == [("before", 5), ("R1", 4), ("R1+R2", 4)]
    assert (x.T @ x).explain("logical") == "Product(Transpose(AppendConst(Columns(Source))), AppendConst(Columns(Source)))"
    assert (x.T @ x).explain() == "SelfCross(AppendConst(Columns(Source)))"
    assert (x.T @ y).explain("physical") == "CrossProduct[colocated](AppendConst(Columns(Source)), Columns(Source))"
    k = x.barrier("none")
    assert (k.T @ k).explain() == "SelfCross(Barrier(Source))" and same_layout(k.node, k.cols(0, 2).node)


def test_every_rule_keeps_the_result(spark, m, a):
    exprs = [m.T @ m, m.T @ m.cols(1, 3), m.append_const(2.0).T @ m.append_const(2.0), (m * 1.0 + 0.0).cols(0, 4).pick_cols([3, 1]), (m.append_const(1.0)).cols(1, 3), (m @ IdentityMatrix(5)) @ DiagonalMatrix(np.arange(5.0)), (m @ np.ones((5, 3))) @ np.ones((3, 2)), ((m * 2.0) * 3.0).rows(5, 20), (m.append_cols(m * 2.0)).cols(5, 8)]
    for e in exprs:
        want = local_backend(e.node) if "RowFilter" not in e.node.show() else (a * 6)[5:20]
        for rules in [(), tuple(RULES), *[(r,) for r in RULES]]:
            assert np.allclose(e.collect(Plan(rules=rules)), want), (e.node.show(), rules)
    assert rewrite(m.T.T.node).sig == m.node.sig
    assert isinstance(rewrite((m @ m.T).node), n.CrossRows)
    thin = rewrite((m @ np.ones((5, 40)) @ np.ones((40, 30)) @ np.ones((30, 2))).node)
    assert thin.show().count("TimesLocal") == 1 and thin.local.shape == (5, 2)
    kept = rewrite((m @ np.ones((5, 1)) @ np.ones((1, 90))).node)
    assert kept.show().count("TimesLocal") == 2
    assert isinstance(rewrite(((m.T @ m.cols(0, 2)).T).node), n.CrossProduct)


@pytest.mark.parametrize("plan", [Plan(self_cross="row_outer"), Plan(self_cross="symmetric"), *[Plan(self_cross="striped", stripes=s) for s in (1, 2, 3, 5)], Plan(self_cross="replicated", stripes=2), Plan(self_cross="block_gram", combine="driver"), Plan(self_cross="block_gram", combine="tree"), Plan(self_cross="codegen"), Plan(rules=(), flip="materialized"), Plan(rules=("R1",), cross="repartition"), Plan(rules=("R1",), cross="broadcast"), Plan(rules=(), product="tile_join")])
def test_self_cross_strategies(m, a, plan):
    assert np.array_equal(dense((m.T @ m).cells(plan), (5, 5)), a.T @ a)


def test_wide_and_odd_shapes(spark):
    for shape in ((3, 300), (1, 1), (1, 4), (2, 7)):
        x = RNG.integers(-5, 6, shape).astype(float)
        d = Matrix.from_local(spark, x)
        for s in {1, 2, shape[1]}:
            assert np.array_equal(dense((d.T @ d).cells(Plan(self_cross="striped", stripes=s)), (shape[1],) * 2), x.T @ x)
        assert np.array_equal((d.T @ d).collect(), x.T @ x)
    empty = Matrix.from_df(spark.createDataFrame([], "key long, c0 double, c1 double"), "key", ["c0", "c1"])
    assert np.array_equal((empty.T @ empty).collect(Plan(self_cross="block_gram")), np.zeros((2, 2)))


def test_cross_strategies(spark, m, a):
    x, y = split(m)
    want = np.hstack([a[:, :4], np.ones((60, 1))]).T @ a[:, 4:]
    for plan in (Plan(), Plan(cross="repartition"), Plan(cross="broadcast"), Plan(col_ranges=2), Plan(combine="tree")):
        assert np.allclose((x.T @ y).collect(plan), want)
    fewer = Matrix.from_df(m.frame().where("key >= 10"), "key", ["c0"])
    assert np.allclose((m.T @ fewer).collect(Plan(cross="repartition")), a[10:].T @ a[10:, :1])
    with pytest.raises(ValueError):
        (m.T @ fewer).collect(Plan(cross="repartition", missing="error"))


def test_plans_scan_once_and_do_not_shuffle(spark, small):
    x, y = split(fx.wide20(spark, small))
    text = x.append_cols(y).explain("spark")
    physical = text[text.index("== Physical Plan ==") :]
    assert physical.count("FileScan") == 1 and "Exchange" not in physical and "o_orderkey" not in physical
    one = fx.wide20(spark, small).cols(0, 1).explain("spark")
    assert "ReadSchema: struct<l_quantity:double>" in one


def test_plan_measures(spark, small):
    x, y = split(fx.wide20(spark, small))
    fused = plan_measures(x.append_cols(y).frame(keyed=False))
    assert (fused["scans"], fused["exchanges"], fused["broadcasts"], fused["python"]) == (1, 0, 0, 0)
    orders, left = (spark.read.parquet(f"{small}/orders.parquet").select("o_orderkey", c) for c in ("o_custkey", "o_totalprice"))
    apart = plan_measures(orders.repartition("o_orderkey").join(left.repartition("o_orderkey").hint("merge"), "o_orderkey"))
    assert (apart["scans"], apart["exchanges"], apart["broadcasts"]) == (2, 2, 0)
    ran = orders.groupBy("o_custkey").count()
    ran.collect()
    assert (plan_measures(ran)["scans"], plan_measures(ran)["exchanges"]) == (1, 1)


def test_random_matrices(spark):
    g, u = generate.gaussian(spark, 4000, 3), generate.uniform(spark, 4000, 2, low=-1.0)
    a, b = g.collect(), u.collect()
    assert np.abs(a.mean(axis=0)).max() < 0.1 and np.abs(np.cov(a.T) - np.eye(3)).max() < 0.1
    assert b.min() > -1 and b.max() < 1 and np.abs(b.mean(axis=0)).max() < 0.1
    again = Matrix.from_df(g.frame().repartition(3), "key", ops.names(3)).collect()
    assert np.array_equal(a, again) and not np.array_equal(a, generate.gaussian(spark, 4000, 3, seed=8).collect())


def test_physical_choice():
    assert fits_local_gram(20, 8, 1 << 20) and not fits_local_gram(5000, 8, 1 << 28)
    assert choose_self_cross(5, Conf())[0] == "codegen" and choose_self_cross(20, Conf())[0] == "block_gram" and choose_self_cross(20, Conf(), True)[0] == "row_outer"
    how, opts = choose_self_cross(20_000, Conf())
    assert how == "striped" and opts["stripes"] == stripes_for(20_000, Conf()) > 1
    assert order_chain([10, 100, 5, 50])[1] == ((0, 1), 2)


def test_tree_combine_equals_driver(spark):
    df = spark.range(0, 1000, 1, 40).select(F.col("id").cast("double").alias("c0"))
    parts = ops.partials(df, ops.column_reader(["c0"]), [(0, 1)])
    for how, fan, last in (("driver", 256, False), ("auto", 3, False), ("tree", 256, False), ("auto", 3, True)):
        got = ops.add_up(parts, 40, 8, how, fan, last)
        assert ops.collect_stripes(got, [1])[0].tolist() == [sum(i * i for i in range(1000))] and (not last or got.count() == 1)


def test_partial_products_are_made_side_by_side(spark, monkeypatch):
    """One job whatever the partitions; beyond a lot's bytes an exchange stands before the driver."""
    sc = spark.sparkContext
    m = Matrix.from_df(spark.range(0, 4000, 1, 24), None, [F.col("id") % k for k in range(2, 12)])
    want = np.array([[float(sum((r % i) * (r % j) for r in range(4000))) for j in range(2, 12)] for i in range(2, 12)])
    for k, room in enumerate((ops.GROUP_BYTES, 2000)):
        monkeypatch.setattr(ops, "GROUP_BYTES", room)
        for combine in ("auto", "driver"):
            sc.setJobGroup(f"gram-{k}-{combine}", "")
            assert np.array_equal((m.T @ m).collect(Plan(combine=combine)), want)
            jobs = len(sc.statusTracker().getJobIdsForGroup(f"gram-{k}-{combine}"))
            assert jobs == 1 or room == 2000 and jobs < 24, (room, combine, jobs)
    sc.setLocalProperty("spark.jobGroup.id", None)


def test_blocks_folds_and_hints(m, a):
    assert np.allclose(m.map_block(lambda k, x: np.hstack([x[:, :1], k[:, None]]), 2).collect(), np.hstack([a[:, :1], np.arange(60)[:, None]]))
    assert np.allclose(m.fold_blocks(lambda x: x.sum(axis=0), np.add, (5,)), a.sum(axis=0))
    for h in ("none", "memory", "memory_ser", "memory_disk", "disk", "reliable"):
        k = m.barrier(h)
        assert np.allclose(k.collect(), a)
        k.release()
    with pytest.raises(MemoryError):
        m.collect(max_bytes=8)


def test_nulls(spark):
    df = spark.createDataFrame([(1, 1.0), (2, None)], "key long, c0 double")
    assert Matrix.from_df(df, "key", ["c0"], nulls="zero").collect().tolist() == [[1.0], [0.0]]
    assert Matrix.from_df(df, "key", ["c0"], nulls="drop").collect().tolist() == [[1.0]]
    with pytest.raises(Exception, match="null in a matrix column"):
        Matrix.from_df(df, "key", ["c0"]).collect()


def test_layout_identity(m):
    x, y = split(m)
    assert same_layout(x.node, y.node) and same_layout((x * 2.0).map_block(lambda k, v: v).node, y.node)
    assert not same_layout(x.map_block(lambda k, v: v, keeps_layout=False).node, y.node)
    assert not same_layout(m.stack(m).node, m.node) and not same_layout(m.rows(0, 5).node, m.node)


def test_joint_evaluation(m, a):
    x, y = split(m)
    g, b = evaluate_together([x.T @ x, x.T @ y])
    z = np.hstack([a[:, :4], np.ones((60, 1))])
    assert np.array_equal(g, z.T @ z) and np.array_equal(b, z.T @ a[:, 4:])


def test_ridge(m, a):
    z, t = np.hstack([a[:, :4], np.ones((60, 1))]), a[:, 4:]
    for lam in (0.0, 3.0):
        want = np.linalg.solve(z.T @ z + lam * np.eye(5), z.T @ t)
        for kw in ({}, {"plan": "two_pipelines"}, {"plan": "two_pipelines", "cache": "memory"}, {"solver": "lu"}):
            assert np.allclose(ridge(m, lam, **kw).beta, want)
    model = ridge(m, 3.0)
    assert np.allclose((model.gram + 3 * np.eye(5)) @ model.beta, model.xty) and model.nrow == 60
    assert np.allclose(model.sse(), ((z @ model.beta - t) ** 2).sum())
    assert np.allclose(predict(model, m.cols(0, 4)).collect(), z @ model.beta)
    assert score(model, m)["rmse"] == pytest.approx(np.sqrt(((z @ model.beta - t) ** 2).mean()))
    assert np.abs(ridge(m, 1e12).beta).max() < 1e-6
    assert np.allclose(ridge_cg(*split(m), 3.0).ravel(), model.beta.ravel())
    with pytest.raises(ValueError):
        ridge(m, -1.0)


def test_factorisations(spark, m, a):
    for how in ("chol", "chol2", "tree"):
        q, r = factor.thin_qr(m, how)
        assert np.allclose(q.collect() @ r, a) and np.allclose(r, np.triu(r)) and (np.diag(r) > 0).all()
        assert np.allclose((q.T @ q).collect(), np.eye(5))
    u, s, v = factor.ssvd(m, 3, power=2)
    assert np.allclose(s, np.linalg.svd(a, compute_uv=False)[:3]) and np.allclose(u.collect() * s, a @ v, atol=1e-6)
    mu, var, comp = factor.spca(m, 3, power=3)
    want = np.linalg.svd(a - a.mean(axis=0), compute_uv=False)[:3] ** 2 / 59
    assert np.allclose(var, want) and np.allclose(factor.pca_gram(m, 3)[1], want) and np.allclose(mu, a.mean(axis=0))
    assert np.allclose(factor.corr(m), np.corrcoef(a.T))


def test_als_objective_does_not_rise(spark):
    cells = spark.createDataFrame([(i, j, float((i * j) % 5 + 1)) for i in range(12) for j in range(9) if (i + j) % 3], "i long, j long, v double")
    for alpha in (None, 0.5):
        _, _, loss = als.als(cells, 2, 3, 0.1, alpha=alpha, weighted_lambda=False)
        assert all(b <= x * (1 + 1e-9) for x, b in zip(loss, loss[1:]))


@settings(max_examples=30, deadline=None)
@given(st.lists(st.tuples(st.integers(0, 5), st.integers(0, 4), st.floats(-5, 5)), max_size=12, unique_by=lambda c: c[:2]), st.integers(0, 100))
def test_local_tensors(cells, seed):
    d = np.zeros((6, 5))
    for i, j, v in cells:
        d[i, j] = v
    r = np.random.default_rng(seed)
    x = r.normal(size=(5, 2))
    csr = CsrMatrix.from_cells((6, 5), cells)
    assert np.allclose(csr, d) and np.allclose(csr @ x, d @ x) and np.allclose(csr.T.to_dense(), d.T) and csr.T[1, 2] == d[2, 1]
    row = {j: v for i, j, v in cells if i == 0}
    for vec in (SparseDictVector(5, row), SparseSeqVector(5, list(row), list(row.values()))):
        assert np.allclose(vec.to_dense(), d[0]) and vec @ x[:, 0] == pytest.approx(d[0] @ x[:, 0]) and vec.norm() == pytest.approx(np.linalg.norm(d[0]))
    rows = RowListMatrix(5)
    rows.append(row)
    rows[0, 1] = 7.0
    assert rows[0, 1] == 7.0 and rows.shape == (1, 5)
    g = x @ x.T
    assert np.allclose(SymmetricPacked.of(g), g) and SymmetricPacked.of(g)[3, 1] == pytest.approx(g[1, 3])
    assert np.allclose(DiagonalMatrix(x[:, 0]) @ x, np.diag(x[:, 0]) @ x)
    up = UpperTriangular(g + 5 * np.eye(5))
    assert np.allclose(up.to_dense() @ up.solve(x), x)


def test_local_solver():
    g = np.array([[4.0, 1.0], [1.0, 3.0]])
    assert solve_local(g, g).method == "cholesky" and solve_local(-g, g).method == "lu" and solve_local(np.ones((2, 2)), np.ones((2, 1))).method == "lstsq"
    assert add_to_diagonal(g, 2.0, True).tolist() == [[6.0, 1.0], [1.0, 3.0]]


def test_sources_and_sinks(spark, m, a, tmp_path):
    for layout in ("wide", "packed", "cell", "block"):
        io.write_matrix(m, f"{tmp_path}/{layout}", layout)
    assert np.array_equal(io.read_matrix(spark, f"{tmp_path}/wide", "key", ops.names(5)).collect(), a)
    assert np.array_equal(Matrix.from_array(spark.read.parquet(f"{tmp_path}/packed"), "key", "v", 5).collect(), a)
    assert np.array_equal(io.from_cells(spark.read.parquet(f"{tmp_path}/cell"), 5).collect(), a)
    assert np.array_equal(io.from_blocks(spark.read.parquet(f"{tmp_path}/block"), 5).collect(), a)
    (tmp_path / "c.mtx").write_text("%%MatrixMarket matrix coordinate real general\n% c\n2 3 2\n1 1 5.5\n2 3 -1\n")
    assert {tuple(r) for r in io.read_coordinate(spark, f"{tmp_path}/c.mtx").collect()} == {(0, 0, 5.5), (1, 2, -1.0)}
    for fmt in ("csv", "json", "orc"):
        m.frame().write.format(fmt).save(f"{tmp_path}/{fmt}")
        schema = "key long, " + ", ".join(f"c{i} double" for i in range(5)) if fmt != "orc" else None
        assert np.array_equal(io.read_matrix(spark, f"{tmp_path}/{fmt}", "key", ops.names(5), fmt, schema).collect(), a)
    got = io.rekey(spark.range(100).repartition(7)).collect()
    assert sorted(r.ordinal for r in got) == list(range(100))
    assert io.rekey(spark.range(0)).collect() == []
    io.save_model(f"{tmp_path}/model.json", beta=a[0])
    assert np.array_equal(io.load_model(f"{tmp_path}/model.json")["beta"], a[0])
