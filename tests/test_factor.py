"""Hand example, invariants, equal plans, edges and measures of the factorisation core."""

import numpy as np
import pytest
from pyspark.sql import functions as F

from dyadfactor import workloads as wl
from dyadfactor.functions import vectors as vc
from dyadfactor.operators import factor as fc
from dyadfactor.operators import fit as ft
from dyadfactor.operators import metrics as mt
from dyadfactor.operators import recommend as rc
from dyadfactor.plans import kernels as kn
from dyadfactor.plans import layout
from dyadfactor.plans import packed as pk
from dyadfactor.sources import dyads as dy

SMALL = "/root/testdata/sf0.001"


@pytest.fixture(scope="module")
def hand(spark):
    a = spark.createDataFrame([(0, 0, 2.0), (1, 1, 4.0)], "i long, j long, a double")
    w = spark.createDataFrame([(0, [1.0]), (1, [2.0])], "i long, w array<double>")
    h = spark.createDataFrame([(0, [1.0]), (1, [1.0])], "j long, h array<double>")
    return a, w, h


def column(frame, key, name):
    return [x for r in sorted(frame.collect(), key=lambda r: r[key]) for x in r[name]]


def dense(a, w, h):
    m, n = max(r.i for r in w) + 1, max(r.j for r in h) + 1
    x, ww, hh = np.zeros((m, n)), np.zeros((m, len(w[0].w))), np.zeros((n, len(h[0].h)))
    for r in a:
        x[r.i, r.j] = r.a
    for r in w:
        ww[r.i] = r.w
    for r in h:
        hh[r.j] = r.h
    return x, ww, hh.T


def test_hand_example(hand):
    a, w, h = hand
    assert column(fc.numerator(a, w, h, "H", fc.Gaussian(), 1), "j", "x") == [2, 8]
    assert fc.gram(w, "w", 1).first()[0] == [5]
    assert column(fc.update(a, w, h, "H", fc.Gaussian(), 1), "j", "h") == pytest.approx([0.4, 1.6])
    assert column(fc.numerator(a, w, h, "H", fc.Poisson(), 1), "j", "x") == [2, 4]
    assert column(fc.update(a, w, h, "H", fc.Poisson(), 1), "j", "h") == pytest.approx([2 / 3, 4 / 3])
    assert column(fc.update(a, w, h, "H", fc.Exponential(), 1), "j", "h") == pytest.approx([2, 2])
    assert column(fc.update(a, w, h, "H", fc.Exponential(support="all"), 1), "j", "h") == pytest.approx([1, 1])


@pytest.fixture(scope="module")
def small(spark):
    a = dy.random_dyads(spark, 30, 20, 0.4, values="poisson").persist()
    return (a, *[x.persist() for x in fc.start(a, 3)])


@pytest.mark.parametrize("name", ["gaussian", "poisson", "exponential"])
def test_updates_match_numpy(small, name):
    a, w, h = small
    x, ww, hh = dense(*[f.collect() for f in small])
    seen, r = x > 0, ww @ hh
    if name == "gaussian":
        want = hh * (ww.T @ x) / (ww.T @ ww @ hh)
    elif name == "poisson":
        want = hh * (ww.T @ (x / r)) / ww.sum(0)[:, None]
    else:
        want = hh * (ww.T @ (x / r**2)) / (ww.T @ np.where(seen, 1 / r, 0))
    got = {r.j: r.h for r in fc.update(a, w, h, "H", fc.MODELS[name], 3).collect()}
    assert all(got[j] == pytest.approx(want[:, j].tolist(), rel=1e-9) for j in got)


@pytest.mark.parametrize("name", ["gaussian", "poisson", "exponential"])
def test_loss_never_rises_and_factors_stay_nonnegative(small, name):
    w, h, losses = ft.fit(small[0], 3, fc.MODELS[name], 5, history=True)
    values = [x for _, x in losses]
    assert all(b <= a + 1e-9 * abs(a) for a, b in zip(values, values[1:], strict=False))
    assert min(min(r.h) for r in h.collect()) >= 0 and min(min(r.w) for r in w.collect()) >= 0


def test_sides_are_symmetric(small):
    a, w, h = small
    flip = fc.update(dy.transpose(a), h.select(F.col("j").alias("i"), F.col("h").alias("w")), w.select(F.col("i").alias("j"), F.col("w").alias("h")), "H", fc.Poisson(), 3)
    assert column(flip, "j", "h") == pytest.approx(column(fc.update(a, w, h, "W", fc.Poisson(), 3), "i", "w"))


def test_elementwise_step_is_the_multiplicative_rule(small):
    one = column(fc.additive_step(*small, "H", 3, "multiplicative"), "j", "h")
    assert one == pytest.approx(column(fc.update(*small, "H", fc.Exponential(), 3), "j", "h"))


def test_exact_product_is_a_fixed_point(spark):
    a = dy.random_dyads(spark, 12, 9, 2.0, values="planted")
    w = spark.range(12).select(F.col("id").alias("i"), F.array(*[0.1 + vc.portable_unit("id", F.lit(f), 9) for f in range(3)]).alias("w"))
    h = spark.range(9).select(F.col("id").alias("j"), F.array(*[0.1 + vc.portable_unit("id", F.lit(f), 10) for f in range(3)]).alias("h"))
    for model in fc.MODELS.values():
        assert column(fc.update(a, w, h, "H", model, 3), "j", "h") == pytest.approx(column(h, "j", "h"))
    assert fc.loss(a, w, h, fc.Gaussian(), 3).first()[0] == pytest.approx(0, abs=1e-9)


@pytest.mark.parametrize("name", ["gaussian", "poisson", "exponential"])
def test_plans_agree(small, name):
    a, w, h = small
    want = column(fc.update(*small, "H", fc.MODELS[name], 3), "j", "h")
    for plan in (*layout.PLANS, "auto"):
        assert column(fc.update(a, w, h, "H", fc.MODELS[name], 3, plan), "j", "h") == pytest.approx(want)
    with pytest.raises(ValueError, match="plan"):
        fc.update(a, w, h, "H", fc.MODELS[name], 3, "none")


def numpy_update(x, ww, hh, name):
    r = ww @ hh
    if name == "gaussian":
        return hh * (ww.T @ x) / (ww.T @ ww @ hh)
    if name == "poisson":
        return hh * (ww.T @ (x / r)) / ww.sum(0)[:, None]
    return hh * (ww.T @ (x / r**2)) / (ww.T @ np.where(x > 0, 1 / r, 0))


@pytest.mark.parametrize("name", ["gaussian", "poisson", "exponential"])
def test_published_rank(spark, name):
    """Rank 128 in few plan nodes, equal to numpy, by a join and by blocks."""
    a = layout.written(dy.random_dyads(spark, 200, 150, 0.1, values="poisson"))
    w, h = (layout.written(x) for x in fc.start(a, 128))
    x, ww, hh = dense(a.collect(), sorted(w.collect()), sorted(h.collect()))
    want = numpy_update(x, ww, hh, name)
    for plan in ("shuffle", "grid"):
        out = fc.update(a, w, h, "H", fc.MODELS[name], 128, plan)
        assert len(out._jdf.queryExecution().optimizedPlan().toString()) < 20_000
        got = {r.j: r.h for r in out.collect()}
        assert len(got) == len(hh[0]) and all(got[j] == pytest.approx(want[:, j].tolist(), rel=1e-9) for j in got)


def test_penalties_at_a_high_rank(spark, small):
    a = small[0]
    w, h = fc.start(a, 17)
    x, ww, hh = dense(a.collect(), sorted(w.collect()), sorted(h.collect()))
    want = hh * (ww.T @ x + 0.1 * hh) / (ww.T @ ww @ hh + 0.5 + 0.1 * (hh @ hh.T @ hh))
    got = {r.j: r.h for r in fc.update(a, w, h, "H", fc.Gaussian(l1=0.5, orthogonal=0.1), 17).collect()}
    assert all(got[j] == pytest.approx(want[:, j].tolist(), rel=1e-9) for j in got)


def test_partial_sums_flush(monkeypatch):
    """Sums handed out early are still whole once added up."""
    from dyadfactor.plans import kernels as kn

    monkeypatch.setattr(kn, "HELD_VALUES", 40)
    rng = np.random.default_rng(1)
    keys, rows = rng.integers(0, 30, 500), rng.random((500, 2))
    sums, got = kn.Partial(2), []
    for at in range(0, 500, 25):
        if full := sums.put(keys[at : at + 25], rows[at : at + 25]):
            got.append(full)
    got.append(sums.rest())
    k, v = kn.add_up(np.concatenate([g[0] for g in got]), np.concatenate([g[1] for g in got]))
    assert len(got) > 1 and k.tolist() == sorted(set(keys.tolist()))
    assert np.allclose(v, [rows[keys == x].sum(0) for x in k])


def test_hot_rows_are_spread(spark):
    """A row with half of all cells is dealt over all partitions, and the update is the same."""
    rows = [(0, j, 1.0 + j % 3) for j in range(400)] + [(i, i % 400, 2.0) for i in range(1, 400)]
    a = spark.createDataFrame(rows, "i long, j long, a double")
    w, h = fc.start(a, 3)
    placed = layout.Placed(a, 8)
    assert placed.hot["i"] == [0] and placed.hot["j"] == []
    sizes = placed.by["i"].groupBy(F.spark_partition_id()).count().collect()
    assert max(r["count"] for r in sizes) < 250
    got = column(fc.update(placed.by["i"], placed.factor(w, "i"), h, "H", fc.Gaussian(), 3, "colocated"), "j", "h")
    assert got == pytest.approx(column(fc.update(a, w, h, "H", fc.Gaussian(), 3), "j", "h"))
    placed.free()


def test_broadcast_beyond_its_bound_is_a_join(small, monkeypatch):
    monkeypatch.setattr(layout, "BROADCAST_BYTES", 10)
    plan = fc.numerator(*small, "H", fc.Gaussian(), 3, "broadcast")._jdf.queryExecution().optimizedPlan().toString()
    assert "strategy=broadcast" not in plan


def test_scratch_is_freed(spark, small):
    import os

    base = layout.folder(spark)
    before = {x for x in os.listdir(base) if x.startswith("factor-")}
    w, h, _ = ft.fit(small[0], 3, fc.Gaussian(), 3)
    assert {x for x in os.listdir(base) if x.startswith("factor-")} - before == {os.path.basename(x.scratch_path) for x in (w, h)}


def test_generator_has_the_density_at_every_size(spark):
    for m, n, d in ((64, 48, 0.1), (4096, 2048, 2.0**-7), (3000, 1000, 0.0005)):
        a = dy.random_dyads(spark, m, n, d)
        assert a.count() == a.select("i", "j").distinct().count() == pytest.approx(m * n * d, rel=0.1)


def test_negatives_are_always_enough(spark):
    """A user who has nearly every column gets all that are left, others exactly the number asked for."""
    rows = [(0, j, 1.0) for j in range(95)] + [(1, j, 1.0) for j in range(100)] + [(2, 5, 1.0)]
    a = spark.createDataFrame(rows, "i long, j long, a double")
    users = rc.top_rows(a, 3)
    got = rc.negatives(a, users, 100, 20).collect()
    own = {(i, j) for i, j, _ in rows}
    assert not own & {(r.i, r.j) for r in got} and len(set(got)) == len(got)
    assert [sum(r.i == i for r in got) for i in range(3)] == [5, 0, 20]


def exchanges(frame):
    """Shuffle exchanges of the executed plan, cached relations not entered."""

    def walk(p):
        name = p.getClass().getSimpleName()
        if name == "AdaptiveSparkPlanExec":
            return walk(p.executedPlan())
        if name.endswith("QueryStageExec"):
            return walk(p.plan())
        below = p.children()
        return (name == "ShuffleExchangeExec") + sum(walk(below.apply(i)) for i in range(below.size()))

    frame.collect()
    return walk(frame._jdf.queryExecution().executedPlan())


def test_colocated_numerator_needs_one_exchange(spark, small):
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
    try:
        placed = layout.Placed(small[0], 8)
        by_row, by_col = placed.by["i"], placed.by["j"]
        w, h = placed.factor(small[1], "i"), placed.factor(small[2], "j")
        for x in (by_row, by_col, w, h):
            x.count()
        assert exchanges(fc.numerator(by_row, w, h, "H", fc.Gaussian(), 3, "colocated")) == 1
        # the second join and the sum share one exchange of cells by column, beside that of the vectors
        assert exchanges(fc.numerator(by_row, w, h, "H", fc.Poisson(), 3, "colocated")) <= 3
    finally:
        spark.conf.unset("spark.sql.autoBroadcastJoinThreshold")


def test_validation_and_edges(spark, small):
    bad = spark.createDataFrame([(0, 0, 1.0), (0, 0, 2.0), (0, 1, 0.0), (1, 0, -1.0), (1, 1, float("nan")), (None, 1, 1.0)], "i long, j long, a double")
    assert dy.validate_dyads(bad, "drop").collect() == [(0, 0, 3.0)]
    with pytest.raises(Exception, match="nonnegative"):
        dy.validate_dyads(bad).collect()
    with pytest.raises(ValueError, match="rank"):
        ft.check_rank(small[0], 21)
    a, w, h = small
    lone = h.union(spark.createDataFrame([(99, [1.0] * 3)], h.schema))
    got = {r.j: r.h for r in fc.update(a, w, lone, "H", fc.Gaussian(), 3).collect()}
    assert got[99] == [0, 0, 0]
    with pytest.raises(ValueError, match="cells"):
        fc.dense_denominator(w, h, "H", 3, max_cells=10)
    with pytest.raises(ValueError, match="block pairs"):
        layout.block_multiply(layout.to_blocks(a, "j", "i", "a", 4, "bi", "bk"), layout.to_blocks(a, "i", "j", "a", 4, "bk", "bj"), 4, 3)


def test_measures(spark):
    assert mt.normalised_slope(wl.points(spark)).first()[0] == pytest.approx(0.7215, abs=1e-4)
    assert layout.choose(10**8, 10**6, 10**9, 10, 10) == "colocated"
    assert layout.choose(1000, 10**6, 10**7, 10, 100) == "broadcast"
    x = spark.range(1, 6).select(vc.weibull_mean(F.lit(1.0), F.col("id").cast("double")).alias("m"), vc.log_gamma(F.col("id").cast("double")).alias("g")).collect()
    import math

    for n, r in enumerate(x, 1):
        assert r.m == pytest.approx(n) and r.g == pytest.approx(math.lgamma(n), abs=1e-9)


def test_svd_matches_numpy(small):
    x, _, _ = dense(*[f.collect() for f in small])
    _, s, _ = rc.svd_fit(small[0], 3, 25)
    assert s == pytest.approx(np.linalg.svd(x)[1][:3].tolist(), rel=1e-3)


def test_ranks(spark):
    rows = [(0, 0, True, 0.5), (0, 1, False, 0.9), (0, 2, False, 0.5), (0, 3, False, 0.1)]
    scores = spark.createDataFrame(rows, "i long, j long, is_holdout boolean, score double")
    assert rc.holdout_rank(scores).first()["rank"] == 2.5


def test_related_columns_against_brute_force(small):
    h = small[2]
    rows = {r.j: np.array(r.h) / np.linalg.norm(r.h) for r in h.collect()}
    got = rc.related_columns(h, h, 3).collect()
    want = {(j, r + 1): o for j in rows for r, o in enumerate(sorted((o for o in rows if o != j), key=lambda o: (-round(rows[j] @ rows[o], 12), o))[:3])}
    assert {(r.j, r["rank"]): r.other for r in got} == want
    assert all(r.cosine == pytest.approx(rows[r.j] @ rows[r.other]) for r in got)


@pytest.mark.parametrize("name", ["count_purchases", "tfidf_smooth", "tfidf_l2", "update_gaussian_h", "negatives", "mean_rank_gaussian", "mean_rank_popularity", "stream_counts", "recommend_top"])
def test_queries_match_sql(spark, name):
    import duckdb

    con = duckdb.connect()
    for t in ("orders", "lineitem", "documents", "events"):
        con.sql(f"create view {t} as select * from '{SMALL}/{t}.parquet'")
    want = con.sql(wl.ORACLE[name]).df()
    got = wl.QUERIES[name](spark, SMALL).toPandas()[list(want.columns)]
    order = list(want.columns)
    assert np.allclose(got.sort_values(order).to_numpy(float), want.sort_values(order).to_numpy(float))


def test_rate_source_and_reading(spark, tmp_path):
    x = dy.read_rates(spark, 10)
    assert x.isStreaming and x.columns == ["timestamp", "i", "j", "a"]
    rows = [(1, 2, 0.5), (3, 4, 1.5)]
    spark.createDataFrame(rows, "u long, v long, x double").coalesce(1).write.parquet(str(tmp_path / "p"))
    spark.createDataFrame(rows, "u long, v long, x double").coalesce(1).write.option("header", True).csv(str(tmp_path / "c"))
    for kind in ("parquet", "csv"):
        got = dy.read_dyads(spark, str(tmp_path / kind[0]), kind, "u", "v", "x")
        assert sorted(map(tuple, got.collect())) == rows


def test_exponential_loss_over_all_cells(spark, small):
    a, w, h = small
    x, ww, hh = dense(*[f.collect() for f in small])
    r = ww @ hh
    got = fc.loss(a, w, h, fc.Exponential(support="all"), 3).first()[0]
    assert got == pytest.approx((np.log(r) + x / r).sum())


def test_start_values(spark):
    ids = spark.range(50).withColumnRenamed("id", "j")
    for method in ("portable", "xxhash"):
        v = np.array(column(fc.init_factor(ids, "j", 4, 2, "h", method), "j", "h"))
        assert v.min() >= 0.1 and v.max() < 1.1 and len(set(v.tolist())) > 190
    with pytest.raises(ValueError, match="method"):
        fc.init_factor(ids, "j", 4, 2, "h", "none")


def test_dense_sums_have_no_bound(spark):
    """More than five million cells, which were refused; both sides, and no side copied."""
    k = 3
    ids = spark.range(2500)
    w = fc.init_factor(ids.withColumnRenamed("id", "i"), "i", k, 1, "w").persist()
    h = fc.init_factor(ids.withColumnRenamed("id", "j"), "j", k, 2, "h").persist()
    _, ww, hh = dense([], w.collect(), h.collect())
    r = ww @ hh
    for side, got, want in (("H", "j", (1 / r).T @ ww), ("W", "i", (1 / r) @ hh.T)):
        assert column(fc.dense_denominator(w, h, side, k), got, "y") == pytest.approx(want.ravel().tolist())
    assert column(fc.y_via_reconstruction(w, h, "H", k), "j", "y") == pytest.approx((r.T @ ww).ravel().tolist())
    uncopied = kn.dense_sums(h, "j", "h", w, "i", "w", k, "inverse")
    assert column(uncopied, "j", "y") == pytest.approx(((1 / r).T @ ww).ravel().tolist())
    a = spark.createDataFrame([(0, 0, 2.0)], "i long, j long, a double")
    assert fc.loss(a, w, h, fc.Exponential(support="all"), k).first()[0] == pytest.approx(np.log(r).sum() + 2 / r[0, 0])


def test_block_plan_has_no_bound_on_pairs(spark):
    """More than 100,000 block pairs, which were refused."""
    n, size = 320 * 320, 2
    left = spark.range(n).selectExpr("id div 320 as bi_", "id % 320 as bk_", "id")
    cells = left.selectExpr("bi_ * 2 + id % 2 as i", "bk_ * 2 + (id div 7) % 2 as j", "cast(1 + id % 5 as double) as a").persist()
    thin = spark.range(640).selectExpr("id as j", "explode(array(0, 1, 2)) as f").selectExpr("j", "f", "cast((j + f) % 11 as double) as v")
    thin = thin.persist()
    got = layout.block_multiply(layout.to_blocks(cells, "i", "j", "a", size, "bi", "bk"), layout.to_blocks(thin, "j", "f", "v", size, "bk", "bj"), size)
    x, y = np.zeros((640, 640)), np.zeros((640, 3))
    for r in cells.collect():
        x[r.i, r.j] += r.a
    for r in thin.collect():
        y[r.j, r.f] += r.v
    z = np.zeros((640, 4))
    for r in got.collect():
        z[r.bi * size + r.r, r.bj * size + r.c] += r.v
    assert np.array_equal(z[:, :3], x @ y) and not z[:, 3].any()


def test_block_plan_of_a_wide_matrix(spark):
    """One cell in each of 102,400 blocks of the plan's own size, which were refused."""
    a = spark.range(320 * 320).selectExpr("256 * (id div 320) as i", "256 * (id % 320) as j", "cast(1 + id % 5 as double) as a").persist()
    w, h = (x.persist() for x in fc.start(a, 3))
    by = {plan: column(fc.numerator(a, w, h, "H", fc.Gaussian(), 3, plan), "j", "x") for plan in ("block", "shuffle")}
    assert len(by["block"]) == 960 and by["block"] == pytest.approx(by["shuffle"])


@pytest.mark.parametrize("slab", [1, 3, 128])
def test_block_product_sends_right_blocks_once(spark, monkeypatch, slab):
    """A right block is not copied for every left block it meets; two columns of right blocks, a left block without partner."""
    monkeypatch.setattr(layout, "SLAB_BLOCKS", slab)
    x, y = np.arange(30 * 12).reshape(30, 12) % 7 % 3.0, np.arange(10 * 6).reshape(10, 6) % 5 % 4.0
    cells = lambda m: spark.createDataFrame([(int(i), int(j), float(m[i, j])) for i, j in zip(*np.nonzero(m), strict=True)], "i long, j long, a double")
    right = layout.to_blocks(cells(y), "i", "j", "a", 2, "bk", "bj")
    product = layout.block_multiply(layout.to_blocks(cells(x), "i", "j", "a", 2, "bi", "bk"), right, 2)
    z = np.zeros((30, 6))
    for r in product.collect():
        z[2 * r.bi + r.r, 2 * r.bj + r.c] += r.v
    assert np.array_equal(z, x[:, :10] @ y)
    plan = product._jdf.queryExecution().optimizedPlan().toString()
    assert "FlatMapCoGroupsInArrow" in plan and "MapInArrow" not in plan.replace("FlatMapCoGroupsInArrow", "")


@pytest.fixture(scope="module")
def blocks(spark, small):
    return pk.Packed.of_cells(small[0])


def test_packed_products_and_fit(small, blocks):
    """Both sides' products, start values and a fit in blocks are those of the joined plans."""
    a, w, h = small
    x, ww, hh = dense(*[f.collect() for f in small])
    ids = {key: blocks.ids[key].tolist() for key in "ij"}
    assert np.allclose(blocks.product("i", hh.T[ids["j"]]), (x @ hh.T)[ids["i"]])
    assert np.allclose(blocks.product("j", ww[ids["i"]]), (x.T @ ww)[ids["j"]])
    assert np.array_equal(pk.start(blocks.ids["i"], 3, 1), ww[ids["i"]])
    got, want = pk.gaussian(blocks, 3, 4), ft.fit(a, 3, fc.Gaussian(), 4)
    assert got[0].ravel() == pytest.approx(column(want[0], "i", "w")) and got[1].ravel() == pytest.approx(column(want[1], "j", "h"))
    assert column(blocks.frame("i", "w", got[0]), "i", "w") == got[0].ravel().tolist()


def test_packed_documents_are_the_indexed_terms(spark):
    """Ids, repeated doc_ids and weights as the joined tables have them; the SVD as numpy's."""
    texts = ["a b c a", "B c d é", "a-b c", "", "zz", "a b c d x", "c c d A", "b d", "d a b", None, "a d"]
    docs = spark.createDataFrame([(3 * n % 9, t) for n, t in enumerate(texts)] + [(50 + n, t) for n, t in enumerate(texts)], "doc_id long, text string")
    a, rows, _ = dy.index_dyads(dy.doc_terms(docs, 3), "doc_id", "term")
    x = np.zeros((rows.count(), a.agg(F.max("j")).first()[0] + 1))
    for r in a.collect():
        x[r.i, r.j] = r.a
    packed = pk.Packed.of_documents(docs, 3)
    some, unit = packed.scale["i"] > 0, np.eye(x.shape[1])[packed.ids["j"]]
    assert np.array_equal(packed.product("i", unit)[some], x)
    assert packed.ids["i"][some].tolist() == list(range(len(x)))
    assert sorted(map(tuple, packed.documents().collect())) == sorted((r.doc_id, r.i) for r in rows.collect())
    y = np.zeros_like(x)
    for r in dy.tfidf(a, norm="l2").collect():
        y[r.i, r.j] = r.a
    weighted = packed.weighted()
    assert np.allclose(weighted.product("i", unit)[some], y)
    assert pk.svd(weighted, 2, 40)[1] == pytest.approx(np.linalg.svd(y)[1][:2].tolist(), rel=1e-6)


def test_cells_taken_out_of_blocks(small, blocks):
    """Without some cells, a whole row among them; the rows' cells as pairs."""
    a, _, _ = small
    x, _, _ = dense(*[f.collect() for f in small])
    rows, columns = np.nonzero(x)
    gone = (rows == rows[0]) | (columns % 5 == 1)
    y = x.copy()
    y[rows[gone], columns[gone]] = 0
    left = blocks.without(blocks.places("i", rows[gone]), blocks.places("j", columns[gone]))
    unit = {key: np.eye(x.shape[key == "j"])[blocks.ids[key]] for key in "ij"}
    assert np.allclose(left.product("i", unit["j"]), y[blocks.ids["i"]]) and np.allclose(left.product("j", unit["i"]), y.T[blocks.ids["j"]])
    assert left.sizes["i"].tolist() == (y > 0).sum(axis=1)[blocks.ids["i"]].tolist() and left.sizes["j"].tolist() == (y > 0).sum(axis=0)[blocks.ids["j"]].tolist()
    some = sorted(set(rows.tolist()))[1:4]
    assert sorted(map(tuple, blocks.pairs(blocks.places("i", np.array(some))).collect())) == [(i, j) for i, j in zip(rows.tolist(), columns.tolist()) if i in some]


@pytest.mark.parametrize("long", [0, 1 << 30])
def test_jobs_share_passes(blocks, monkeypatch, long):
    """Fits and decompositions together give what each gives alone, in as many passes as the longest; beyond the bound they take turns."""
    monkeypatch.setattr(pk, "LONG", long)
    made = []
    product = pk.Packed.product
    monkeypatch.setattr(pk.Packed, "product", lambda self, own, factor, power=1: made.append(factor.shape[1]) or product(self, own, factor, power))
    want = [pk.gaussian(blocks, 3, 4), pk.gaussian(blocks, 2, 4), pk.svd(blocks, 2, 3)]
    made.clear()
    jobs = lambda: [pk.gaussian_job(blocks, 3, 4), pk.gaussian_job(blocks, 2, 4), pk.svd_job(blocks, 2, 3)]
    got = pk.together(blocks, jobs())
    assert len(made) == 8 and max(made) == 7
    monkeypatch.setattr(pk, "FACTOR_BYTES", 8 * 4 * max(len(x) for x in blocks.ids.values()))
    made.clear()
    for found in (got, pk.together(blocks, jobs())):
        for x, y in zip(found, want, strict=True):
            assert all(np.allclose(p, q) for p, q in zip(x, y, strict=True))
    assert max(made) <= 4 and sum(made) == 8 * 5 + 7 * 2


def test_packed_recommendations_against_brute_force(small, blocks):
    """The bound on scores passes over no column, rows that lack fewer than asked for included."""
    x, _, _ = dense(*[f.collect() for f in small])
    w, h = pk.start(blocks.ids["i"], 3, 4), pk.start(blocks.ids["j"], 3, 6)
    for wanted in (5, 18):
        want = []
        for at, i in enumerate(blocks.ids["i"].tolist()):
            scored = sorted((-float(w[at] @ h[n]), j) for n, j in enumerate(blocks.ids["j"].tolist()) if not x[i, j])
            want += [(i, j, -v, r) for r, (v, j) in enumerate(scored[:wanted], 1) if i % 2 == 0]
        got = sorted(tuple(r) for r in pk.recommend(blocks, w, h, 2, wanted).collect())
        assert [(i, j, r) for i, j, _, r in got] == [(i, j, r) for i, j, _, r in sorted(want, key=lambda r: (r[0], r[1]))]
        assert [r[2] for r in got] == pytest.approx([r[2] for r in sorted(want, key=lambda r: (r[0], r[1]))])
