"""Operands of one layout meet without an exchange; key joins are checked; partial results and broadcasts are bounded."""

from pathlib import Path

import numpy as np
import pytest
from pyspark.sql import functions as F

from matplan.algorithms import bayes, cooc, factor
from matplan.functions import encode
from matplan.matrix import Matrix, Plan, _Lower, local_backend
from matplan.operators import products as ops
from matplan.plans.measures import plan_measures
from matplan.plans.physical import Conf, aligned, choose_cross, same_layout
from matplan.plans.rewrite import rewrite
from matplan.sources import generate, io

RNG = np.random.default_rng(1)
A = RNG.integers(-9, 10, (70, 5)).astype(float)


@pytest.fixture(scope="module")
def path(spark, tmp_path_factory):
    """Rows in three files, in no order, with a key that repeats."""
    p = str(tmp_path_factory.mktemp("rows"))
    rows = [(int(i), int(i) // 3, *map(float, r)) for i, r in enumerate(A)]
    spark.createDataFrame(rows, "key long, twice long, " + ", ".join(f"c{j} double" for j in range(5))).repartition(3).write.parquet(f"{p}/a")
    return f"{p}/a"


def read(spark, path, key="key", cols=5):
    return Matrix.from_df(spark.read.parquet(path), key, ops.names(cols))


def exchanges(product, plan=None):
    node = rewrite(product.node, (plan or Plan()).rules)
    df, _ = _Lower(product.spark, plan or Plan()).cross_feed(node)
    found = plan_measures(df)
    return found["exchanges"], found["scans"], found["python"]


@pytest.mark.parametrize("key", ["key", "twice", None])
def test_block_maps_and_wide_factors_meet_in_place(spark, path, key):
    m = read(spark, path, key)
    square, wide = lambda k, v: v * v, RNG.integers(-3, 4, (5, 200)).astype(float)
    for left, right, want in (
        (m.cols(0, 2).map_block(square), m.col(4), (A[:, :2] ** 2).T @ A[:, 4:]),
        (m.map_block(square), m.map_block(lambda k, v: v + 1), (A * A).T @ (A + 1)),
        (m @ wide, m.cols(0, 2), (A @ wide).T @ A[:, :2]),
        ((m.map_block(square) + m).append_const(), m.col(1), np.hstack([A * A + A, np.ones((70, 1))]).T @ A[:, 1:2]),
        (m.map_block(square).row_scale(m.col(0)), m, (A * A * A[:, :1]).T @ A),
    ):
        product = left.T @ right
        assert "CrossProduct[colocated]" in product.explain("physical")
        assert exchanges(product)[:2] == (0, 1)
        assert np.allclose(product.collect(), want) and np.allclose(product.collect(Plan(col_ranges=3)), want)
    x = m.map_block(square)
    assert np.allclose((x.T @ x).collect(Plan(self_cross="block_gram")), (A * A).T @ (A * A))


@pytest.mark.parametrize("hint", ["memory", "memory_disk", "reliable", "none"])
def test_barriers_keep_the_layout(spark, path, hint):
    m = read(spark, path, "twice")
    x = (m.cols(0, 3).map_block(lambda k, v: v * 2) + 1.0).barrier(hint)
    again = (x * 3.0).barrier(hint)
    y = m.cols(3, 5).map_block(lambda k, v: v - 1)
    want = (A[:, :3] * 2 + 1).T @ (A[:, 3:] - 1)
    for left, right, result in ((x, y, want), (again, y, 3 * want), (x, again, 3 * (A[:, :3] * 2 + 1).T @ (A[:, :3] * 2 + 1)), (y, x, want.T), (x, y.barrier(hint), want)):
        assert exchanges(left.T @ right)[0] == 0 and np.allclose((left.T @ right).collect(), result)
    alone = m.cols(0, 3).barrier(hint, carry=False)
    assert not same_layout(alone.node, m.node)
    for k in (x, again, alone):
        k.release()


def test_row_ranges_with_user_code(spark, path):
    m = read(spark, path)
    x = m.map_block(lambda k, v: v + k[:, None]).rows(10, 40)
    y = m.rows(10, 40).cols(0, 2)
    key = np.arange(70)[:, None]
    assert same_layout(x.node, y.node) and np.allclose((x.T @ y).collect(), (A + key)[10:40].T @ A[10:40, :2])
    assert np.allclose(x.collect(), (A + key)[10:40])
    pushed = m.rows(10, 40).map_block(lambda k, v: v).explain("spark")
    assert "PushedFilters: [IsNotNull(key), GreaterThanOrEqual(key,10), LessThan(key,40)]" in pushed


def test_two_readings_are_the_same_rows(spark, path):
    a, b = read(spark, path), read(spark, path)
    assert rewrite((a.T @ b).node).show() == "SelfCross(Source)"
    assert aligned(read(spark, path, cols=2).node, b.node) and exchanges(read(spark, path, cols=2).T @ b)[:2] == (0, 1)
    assert not aligned(a.node, read(spark, path, "twice").node)
    assert not aligned(a.node, Matrix.from_df(spark.read.parquet(path).where("key > 3"), "key", ops.names(5)).node)


def test_a_table_written_again_is_another(spark, tmp_path):
    spark.range(5).selectExpr("id AS key", "CAST(id AS DOUBLE) AS c0").write.parquet(f"{tmp_path}/t")
    old = read(spark, f"{tmp_path}/t", cols=1)
    spark.range(9).selectExpr("id AS key", "CAST(id AS DOUBLE) AS c0").write.mode("overwrite").parquet(f"{tmp_path}/t")
    assert not aligned(old.node, read(spark, f"{tmp_path}/t", cols=1).node)


def test_key_joins_fail_on_repeated_keys(spark, path):
    twice, other = read(spark, path, "twice"), Matrix.from_local(spark, np.ones((24, 1)))
    for how in ("repartition", "broadcast", "broadcast_left"):
        with pytest.raises(Exception, match="row keys repeat"):
            (twice.T @ other).collect(Plan(cross=how))
        assert np.allclose((read(spark, path).T @ Matrix.from_local(spark, np.ones((70, 1)))).collect(Plan(cross=how)), A.sum(axis=0)[:, None])
    with pytest.raises(Exception, match="row keys repeat"):
        twice.append_cols(other).collect()
    assert (twice.T @ other).collect(Plan(cross="repartition", unique="trusted")).shape == (5, 1)


def test_the_chooser_counts_small_sides(spark, path):
    m, small = read(spark, path), Matrix.from_local(spark, np.ones((70, 1)))
    assert "[broadcast" in (m.T @ small).explain("physical")
    assert choose_cross(m.node, small.node, Conf(broadcast_bytes=8), _Lower(spark, Plan(conf=Conf(broadcast_bytes=8))).row_bound) == "repartition"
    with pytest.raises(MemoryError):
        (m.T @ small).collect(Plan(cross="broadcast", conf=Conf(broadcast_bytes=8)))
    with pytest.raises(MemoryError):
        (m @ np.ones((5, 300))).collect(Plan(conf=Conf(broadcast_bytes=100)))


def test_bucketed_tables_join_without_an_exchange(spark, path):
    m = read(spark, path)
    for name, part in (("layout_x", m.cols(0, 3)), ("layout_y", m.cols(3, 5))):
        spark.sql(f"DROP TABLE IF EXISTS {name}")
        io.write_bucketed(part, name, 4)
    x, y = io.read_bucketed(spark, "layout_x", "key", ops.names(3)), io.read_bucketed(spark, "layout_y", "key", ops.names(2))
    assert "CrossProduct[bucketed]" in (x.T @ y).explain("physical")
    assert exchanges(x.T @ y)[0] == 0 and np.allclose((x.T @ y).collect(), A[:, :3].T @ A[:, 3:])
    for name in ("layout_x", "layout_y"):
        spark.sql(f"DROP TABLE {name}")


def test_partials_do_not_grow_with_rows(spark):
    df = spark.range(0, 200_000, 1, 4).selectExpr(*[f"CAST(id % {j + 3} AS DOUBLE) AS c{j}" for j in range(6)])
    got = ops.partials(df, ops.column_reader(ops.names(6)), ops.ranges(6, 3), True).groupBy("stripe").count().collect()
    assert {r.stripe: r["count"] for r in got} == {0: 4, 1: 4, 2: 4}  # one a task, not one per block of rows
    few, tasks = ops.fewer(df, 4, 2)
    assert tasks == 2 and few.rdd.getNumPartitions() == 2
    assert ops._passes([(0, 2), (2, 4), (4, 6)], [12, 8, 4], 100) == [[0], [1, 2]]
    m = Matrix.from_df(df, None, ops.names(6))
    whole = (m.T @ m).collect()
    tight = Plan(self_cross="striped", stripes=3, conf=Conf(task_bytes=2000, fan_in=2))
    assert np.array_equal(np.array([[r.v for r in sorted((c for c in (m.T @ m).cells(tight).collect() if c.i == i), key=lambda c: c.j)] for i in range(6)]), whole)


def test_results_for_the_driver_are_bounded(spark, path):
    m = read(spark, path)
    b = Matrix.from_local(spark, np.ones((5, 3)))
    for x in (m @ b, m.T @ m, m.T @ m.cols(0, 2), m @ m.T, m):
        with pytest.raises(MemoryError):
            x.collect(max_bytes=8)
    assert np.allclose((m @ b).collect(), A @ np.ones((5, 3)))
    small = Conf(driver_bytes=100, task_bytes=4000)
    cells = {(c.i, c.j): c.v for c in (m.T @ m.cols(0, 4)).cells(Plan(conf=small)).collect()}
    assert all(cells[i, j] == v for (i, j), v in np.ndenumerate(A.T @ A[:, :4]))
    assert "striped" in (m.append_cols(m * 2.0).T @ m.append_cols(m * 2.0)).explain("physical", Plan(conf=small))
    with pytest.raises(MemoryError):
        (m.T @ m).cells(Plan(self_cross="block_gram", conf=small))


def test_sparse_matrices(spark):
    a, b = (RNG.integers(0, 3, (12, 7)) * (RNG.random((12, 7)) < 0.4) for _ in range(2))
    cells = lambda x: spark.createDataFrame([(int(i), int(j), float(x[i, j])) for i, j in zip(*np.nonzero(x))], "i long, j long, v double")
    x, y = Matrix.from_cells(cells(a), 7), Matrix.from_cells(cells(b), 7)
    dense = lambda f, shape: local_backend(Matrix.from_cells(f, shape[1]).node)[: shape[0]]
    assert np.array_equal((x.T @ x).collect(), a.T @ a) and np.array_equal((x.T @ y).collect(), a.T @ b)
    assert "SelfCross[row_outer]" in (x.T @ x).explain("physical") and "CrossProduct[cell_join]" in (x.T @ y).explain("physical")
    assert np.array_equal((x @ y.T).collect(), a @ b.T) and np.array_equal(dense((x + y).cells(), (12, 7)), a + b)
    for hot in (1, 2, 3):  # rows of more cells than that are dealt
        got = ops.cell_cross(cells(a), cells(b), row_cells=hot)
        same = ops.cell_cross(cells(a), cells(a), symmetric=True, row_cells=hot)
        assert np.array_equal(dense(got, (7, 7)), a.T @ b) and np.array_equal(dense(same, (7, 7)), a.T @ a)


def spectrum(rows, values, seed=0):
    r = np.random.default_rng(seed)
    u, v = np.linalg.qr(r.standard_normal((rows, len(values))))[0], np.linalg.qr(r.standard_normal((len(values),) * 2))[0]
    return u, v, u * values @ v.T


def test_small_singular_values(spark):
    values = 10.0 ** -np.arange(11)
    _, _, a = spectrum(400, values)
    m = Matrix.from_local(spark, a)
    u, s, v = factor.ssvd(m, 11)
    assert np.abs(s / values - 1).max() < 1e-4 and np.abs(s[:7] / values[:7] - 1).max() < 1e-8
    assert np.allclose(u.collect() * s, a @ v, atol=1e-12)
    for how in ("chol", "chol2", "tree"):  # the first two go over to the tree
        q, r = factor.thin_qr(m, how)
        q = q.collect()
        assert np.abs(q.T @ q - np.eye(11)).max() < 1e-9 and np.abs(q @ r - a).max() < 1e-9 and np.allclose(r, np.triu(r))


def test_projection_of_many_columns(spark):
    values = np.concatenate([[50.0, 20, 10, 5], np.full(56, 0.01)])
    _, _, a = spectrum(300, values, 3)
    m = Matrix.from_local(spark, a + 4.0)
    u, s, v = factor.ssvd(m, 4, oversample=6)
    assert np.allclose(s, np.linalg.svd(a + 4.0, compute_uv=False)[:4], rtol=1e-9) and np.allclose(np.abs(u.collect().T @ u.collect()), np.eye(4), atol=1e-6)
    mu, var, comp = factor.spca(m, 3, oversample=6)
    c = a - a.mean(axis=0)
    assert np.allclose(mu, (a + 4.0).mean(axis=0)) and np.allclose(var, np.linalg.svd(c, compute_uv=False)[:3] ** 2 / 299, rtol=1e-8)
    low = Matrix.from_local(spark, np.outer(np.arange(40.0), [1.0, 2, 0, 1]))
    _, s, _ = factor.ssvd(low, 3)
    assert s[0] == pytest.approx(np.linalg.norm(np.arange(40)) * np.sqrt(6)) and s[1] < 1e-9 * s[0] and len(s) == 3


def test_naive_bayes_predicts_every_document(spark):
    docs = spark.createDataFrame([(0, "alpha beta"), (1, "alpha"), (2, "gamma gamma"), (3, "never seen"), (4, "..."), (5, "gamma")], "doc long, text string")
    counts = bayes.term_counts(docs, "doc", "text")
    labels = spark.createDataFrame([(0, "x"), (1, "x"), (2, "y")], "doc long, label string")
    for variant in ("multinomial", "complement"):
        got = bayes.predict(counts, bayes.fit(counts, labels, variant=variant), docs.select("doc"), variant)
        assert {r.doc: r.label for r in got.collect()} == {0: "x", 1: "x", 2: "y", 3: "x", 4: "x", 5: "y"}


def test_hot_users_lose_no_pair(spark):
    inter = spark.createDataFrame([(0, i) for i in range(30)] + [(1, 3), (1, 4), (2, 4), (2, 3)], "u long, it long")
    got = {(r.i, r.j): r.n for r in cooc.cooccurrence(cooc.binarize(inter, "u", "it")).collect()}
    assert len(got) == 30 * 29 and got[3, 4] == got[4, 3] == 3 and got[0, 1] == 1


def test_group_vectors_and_vocabularies(spark):
    rows = [(int(g), v.tolist()) for g, v in zip(RNG.integers(0, 9, 200), RNG.normal(size=(200, 4)))]
    df = spark.createDataFrame(rows, "g long, v array<double>").repartition(5)
    want = {g: np.sum([v for k, v in rows if k == g], axis=0) for g in {k for k, _ in rows}}
    for kw in ({}, {"compensated": True}, {"bound": 2}):
        got = {r.g: r.s for r in encode.vector_sum(df, "g", "v", 4, **kw).collect()}
        assert set(got) == set(want) and all(np.allclose(got[g], want[g]) for g in want)
    tiny = spark.createDataFrame([(0, [v]) for v in [1e16] + [1.0] * 1000 + [-1e16]], "g long, v array<double>").coalesce(1)
    assert encode.vector_sum(tiny, "g", "v", 1, compensated=True).first().s == [1000.0]
    coded, vocab = encode.index_encode(spark.createDataFrame([("b",), ("a",), (None,), ("b",)], "w string"), "w")
    assert {(r.w, r.w_idx) for r in coded.collect()} == {("a", 0), ("b", 1), (None, None)} and coded.count() == 4


def test_partition_pruning(spark, tmp_path):
    df = spark.range(100).selectExpr("id AS key", "id % 5 AS part", "CAST(id AS DOUBLE) AS c0")
    df.write.partitionBy("part").parquet(f"{tmp_path}/p")
    m = Matrix.from_df(spark.read.parquet(f"{tmp_path}/p").where("part = 3"), "key", ["c0"])
    plan = m.explain("spark")
    assert "PartitionFilters: [isnotnull(part" in plan and "(part" in plan.split("PartitionFilters")[1][:80]
    assert (m.T @ m).collect()[0, 0] == sum(k * k for k in range(100) if k % 5 == 3)


def test_a_cluster_needs_a_shared_folder(spark, monkeypatch):
    class Context:
        master = "spark://somewhere:7077"

        class _jsc:
            @staticmethod
            def sc():
                return Context._jsc

            class getCheckpointDir:
                def isEmpty(self):
                    return True

        @staticmethod
        def getConf():
            return {}

    class Session:
        sparkContext = Context

    with pytest.raises(ValueError, match="spark.checkpoint.dir"):
        io.checkpoint_dir(Session)


def test_late_rows_are_dropped_and_timely_ones_kept(spark, tmp_path):
    from matplan.streaming import gram

    at = lambda s: F.timestamp_seconds(F.lit(1_700_000_000 + s))
    # Rows are late by the watermark that the batch before worked with, so it takes three files.
    for k, seconds in enumerate(([0, 60, 4000], [4100], [30, 4010, 9000])):  # the third: over the delay late, within it, new
        for s in seconds:
            spark.range(1).select(at(s).alias("ts"), F.lit(float(s)).alias("value")).coalesce(1).write.mode("append").parquet(f"{tmp_path}/f{k}")

    def run(order, per):
        import glob
        import os
        import shutil
        import time

        src = f"{tmp_path}/in-{len(os.listdir(tmp_path))}"
        os.makedirs(src)
        for i, k in enumerate(order):
            spark.read.parquet(f"{tmp_path}/f{k}").coalesce(1).write.parquet(f"{src}-w{k}")
            (found,) = glob.glob(f"{src}-w{k}/*.parquet")
            shutil.copy(found, f"{src}/{i}.parquet")
            os.utime(f"{src}/{i}.parquet", (time.time() - 100 + i, time.time() - 100 + i))
        got = gram.windowed_gram(gram.read_stream(spark, src, files_per_trigger=per), F.window("ts", "10 minutes"), {"v": F.col("value")}, "5 minutes")
        return sorted((r.w_start, r.n) for r in gram.run_once(got, "append").collect())

    w = lambda s: (1_700_000_000 + s) // 600 * 600
    one, two = dict(run((0, 1, 2), None)), dict(run((0, 1, 2), 1))
    assert one[w(0)] == 3 and two[w(0)] == 2  # the row of second 30 came a file too late
    assert one[w(4000)] == two[w(4000)] == 3  # that of second 4010 came within the delay


def test_random_projection_of_generated_rows(spark):
    m = generate.gaussian(spark, 3000, 12)
    s = factor.ssvd(m, 3, power=3)[1]
    assert np.allclose(s, np.linalg.svd(m.collect(), compute_uv=False)[:3], rtol=1e-3)


@pytest.mark.parametrize("key", ["key", "twice", None])
def test_a_flip_that_is_carried_out_does_not_send_the_key_with_every_cell(spark, path, key):
    """The general product in blocks of rows: no key is read, repeated ones don't multiply rows, and what is written goes again."""
    m, plan = read(spark, path, key), Plan(rules=(), flip="materialized")
    x = m.cols(0, 3).append_const(1.0)
    wide = np.hstack([A[:, :3], np.ones((70, 1))])
    for right, want in ((x, wide), (m.cols(3, 5).map_block(lambda k, a: a * 2.0), 2 * A[:, 3:5])):
        got = (x.T @ right).cells(plan)
        dense = np.zeros((4, want.shape[1]))
        for r in got.collect():
            dense[r.i, r.j] = r.v
        assert np.array_equal(dense, wide.T @ want) and got.count() == dense.size
    assert np.array_equal((x.T @ x).collect(plan), wide.T @ wide)
    assert "Product[blocks]" in (x.T @ x).explain("physical", plan)
    assert not [p for p in Path(io.checkpoint_dir(spark).removeprefix("file:")).glob("blocks-*") if p.is_dir()]


def test_blocks_of_a_product_are_flipped_by_an_exchange(spark, path):
    df, read_block = _Lower(spark, Plan()).feed(read(spark, path).node)
    blocks = io.keep(ops.blocks_of(df, read_block, True, 16), "blocks")
    flipped = ops.flip_blocks(blocks)
    assert plan_measures(flipped)["exchanges"] == 1 and flipped.count() == 5 * blocks.count()
    assert blocks.agg(F.sum("n")).first()[0] == 70 and blocks.agg(F.max("n")).first()[0] <= 16 < blocks.count() * 16
    assert np.array_equal(ops.block_product(flipped, blocks, 5, 5), A.T @ A)
    nothing = io.keep(blocks.limit(0), "blocks")
    assert np.array_equal(ops.block_product(ops.flip_blocks(nothing), nothing, 5, 5), np.zeros((5, 5)))
    io.dropped(nothing)
    io.dropped(blocks)


@pytest.mark.parametrize("how", ["broadcast", "broadcast_left"])
def test_a_side_over_the_broadcast_bound_goes_in_lots(spark, path, how):
    """Every pair of rows is met once, whatever the lots; keys are checked, by length where they are text."""
    m, ints = read(spark, path), spark.range(0, 140, 2).selectExpr("cast(id as int) key", "cast(id as double) c0")
    plan = Plan(cross=how, conf=Conf(broadcast_bytes=400))
    y = Matrix.from_df(ints, "key", ["c0"])
    low = _Lower(spark, plan)
    feeds = list(low.cross_feeds(rewrite((m.T @ y).node)))
    assert len(feeds) > 1 and {lots for _, _, lots in feeds} == {low.lots(rewrite((m.T @ y).node), how)}
    want = (A[::2] * np.arange(0, 70, 2)[:, None]).sum(axis=0)[:, None]
    assert np.array_equal((m.T @ y).collect(plan), want)
    cells = (m.T @ y).cells(Plan(cross=how, conf=Conf(broadcast_bytes=400, driver_bytes=8))).collect()
    assert sorted((r.i, r.j, r.v) for r in cells) == [(i, 0, v) for i, v in enumerate(want[:, 0])]
    text = Matrix.from_df(spark.read.parquet(path).selectExpr("concat('a long key of a row: ', key) AS key", *ops.names(5)), "key", ops.names(5))
    x = (text.cols(0, 4).T @ text.col(4)).node
    assert low.lots(rewrite(x), how) > _Lower(spark, plan).lots(rewrite((m.cols(0, 4).T @ m.col(4)).node), how)
    assert np.array_equal((text.cols(0, 4).T @ text.col(4)).collect(plan), A[:, :4].T @ A[:, 4:])
    with pytest.raises(Exception, match="row keys repeat"):
        (read(spark, path, "twice").T @ y).collect(plan)
    assert not [p for p in Path(io.checkpoint_dir(spark).removeprefix("file:")).glob("lots-*") if p.is_dir()]
