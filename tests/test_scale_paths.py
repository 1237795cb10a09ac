"""Paths that small tables do not take by themselves: wide points, large groups, limits; and the experiments."""

import inspect

import numpy as np
import pytest
from pyspark.sql import functions as F

from autok.functions import stats
from autok.operators import boxes as bx
from autok.operators import kdtree as kt
from autok.operators import kmeans as km
from autok.operators import leafinit as li
from autok.operators import merge as mg
from autok.operators import splitting as sp
from autok.operators import wide
from autok.plans import estimate as est
from autok.plans import experiment as ex
from autok.plans import local
from autok.plans import spread
from autok.plans.ml import TreeMerge
from autok.sources import generator as gen
from autok.sources import points as pts
from autok.streaming import streams as st


def table_of(spark, x, **more):
    rows = [(i, *[int(v[i]) for v in more.values()], *map(float, r)) for i, r in enumerate(x)]
    return spark.createDataFrame(rows, ["point_id", *more, *[f"f{i}" for i in range(x.shape[1])]]).repartition(3), [f"f{i}" for i in range(x.shape[1])]


def test_blocks_of_784_features(spark):
    rng = np.random.default_rng(0)
    axis = rng.normal(0, 1, 784)
    axis /= np.linalg.norm(axis)
    x = rng.normal(0, 0.3, (240, 784)) + np.outer(rng.normal(0, 6, 240), axis) + 5
    group = np.arange(240) % 2
    df, f = table_of(spark, x, grp=group)
    got = {r["grp"]: r for r in bx.summarize(df, ["grp"], f).collect()}
    for g in (0, 1):
        b = x[group == g]
        assert got[g]["n"] == len(b) and np.allclose(got[g]["g"], b.mean(axis=0)) and np.allclose(got[g]["maxes"], b.max(axis=0))
        assert got[g]["sse"] == pytest.approx(((b - b.mean(axis=0)) ** 2).sum())
    axes, passes = wide.principal_axes(df, f, ["grp"], {(g,): np.array(got[g]["g"]) for g in got}, rounds=12)
    for g in (0, 1):
        value, v = stats.principal_axis(np.cov(x[group == g].T, bias=True), "eig")
        assert axes[(g,)][0] == pytest.approx(value, rel=1e-3) and abs(axes[(g,)][1] @ v) > 0.999
    assert passes <= 12


def test_searches_of_wide_points(spark):
    rng = np.random.default_rng(1)
    x = np.concatenate([rng.normal(0, 1, (90, 70)), rng.normal(9, 1, (60, 70))])
    df, f = table_of(spark, x)
    df = df.persist()
    state = sp.g_means(df, f, "point_id", rounds=4)
    label = km.nearest(x, state.centers()[0][1])
    assert label.max() >= 1 and not set(label[:90].tolist()) & set(label[90:].tolist())
    assert 2 <= len(sp.x_means(df, f, 2, rounds=3, refine_rounds=2).groups[0]) <= 2
    df.unpersist()


@pytest.mark.parametrize("bucket_rows", [1_000_000, 50])
def test_exact_normality_of_all_rows(spark, bucket_rows):
    rng = np.random.default_rng(2)
    samples = {0: rng.normal(3, 2, 700), 1: np.round(rng.exponential(1, 900), 1), 2: np.full(20, 4.0), 3: np.array([1.0])}
    df = spark.createDataFrame([(g, float(z)) for g, v in samples.items() for z in v] + [(0, None)], "g int, z double")
    got = {r["g"]: r for r in stats.anderson_darling(df, ["g"], "z", bucket_rows=bucket_rows, buckets=7).collect()}
    for g in (0, 1):
        assert got[g]["n"] == len(samples[g]) and got[g]["a2"] == pytest.approx(stats.ad_statistic(samples[g]), rel=1e-6)
    assert got[0]["gaussian"] and not got[1]["gaussian"] and got[2]["gaussian"] is None and got[3]["gaussian"] is None


def test_limits_are_noted_and_off_by_default(spark):
    m = gen.mixture("mix5_2d_apart")
    rows = pts.cut(gen.rows(spark, "/root/testdata/sf0.001", m), "points")
    count = sp.Counters()
    sp.g_means(rows, m.features, "point_id", count=count, rounds=3, max_rounds=1)
    assert count.stopped == "rounds"
    count = sp.Counters()
    state = sp.g_means(rows, m.features, "point_id", count=count, rounds=4)
    assert count.stopped == "" and all(r[2] for r in state.groups[0])
    start = sp.g_means(rows, m.features, "point_id", rounds=3, k_min=3, max_rounds=1)
    assert len(start.groups[0]) >= 3
    for f in (est.estimate, sp.g_means):
        assert all(p.default is None for n, p in inspect.signature(f).parameters.items() if n in ("safety", "max_rounds", "k_max", "test_rows") and p.default is not p.empty)


def test_large_leaves_use_all_rows(spark):
    m = gen.mixture("mix5_2d_apart")
    rows = pts.cut(gen.rows(spark, "/root/testdata/sf0.001", m), "points")
    tree = kt.build_tree(rows, m.features)
    routed = kt.route(rows, tree)
    auto = li.init_leaves(routed, tree, 25, "auto", max_leaf_rows=200, rounds=6)
    both = {li_: len(ids) for li_, (ids, _) in auto.items()}
    assert set(both) == set(tree.leaves)
    boxes = li.leaf_boxes(routed, tree, auto)
    assert boxes.agg(F.sum("n")).first()[0] == rows.count()
    assert not any("sample" in str(v) for v in (est.TreeMergeEstimator(25).leaf_mode, est.TreeMergeEstimator(25).tree_mode))


def test_one_set_of_defaults():
    e, stage, stream = est.TreeMergeEstimator(25), TreeMerge(), inspect.signature(st.remerge).parameters
    assert (e.th_evo, e.thevo_rule) == (stage.getOrDefault("thEvo"), stage.getOrDefault("thEvoRule")) == (stream["th"].default, stream["rule"].default) == (mg.TH_EVO, mg.THEVO_RULE)


def test_seeds_by_oversampling_find_every_cluster(spark):
    rng = np.random.default_rng(4)
    means = np.array([[i * 20.0, (i % 5) * 20.0] for i in range(20)])
    x = np.concatenate([m + rng.normal(0, 1, (40, 2)) for m in means])
    df, f = table_of(spark, x)
    got = km.seeds(df, f, 20, "point_id")
    assert len(got) == 20 and len(set(km.nearest(got, means).tolist())) >= 18
    assert len(km.seed_oversampled(df.limit(0), f, 20, "point_id")) == 0 and len(km.seed_oversampled(df.limit(3), f, 20, "point_id")) == 3


def test_joins_refuse_long_lists(spark):
    c = spark.createDataFrame([(i, [0.0]) for i in range(5)], "cluster int, g array<double>")
    with pytest.raises(ValueError, match="too many"):
        km.assign_by_join(spark.createDataFrame([(1, 0.5)], "point_id int, f0 double"), c, ["f0"], ["point_id"], most=4)


def test_block_runs_find_what_the_plans_find(spark):
    m = gen.mixture("mix5_2d")
    rows = pts.cut(gen.rows(spark, "/root/testdata/sf0.01", m), "points")
    model = est.TreeMergeEstimator(25).fit(rows, m.features)
    x = rows.select(*m.features).toPandas().to_numpy()
    label = local.tree_merge(x, 25)
    assert sorted(np.bincount(label).tolist()) == pytest.approx(sorted(model.boxes.n.tolist()), abs=0.02 * len(x)) and label.max() + 1 == model.k


def test_grid_of_experiments(spark):
    runs = ex.three_methods(spark, "/root/testdata/sf0.001", ["mix10_4d", "embeddings"], 2).collect()
    assert len(runs) == 12 and {r["algo"] for r in runs} == {"tme", "g", "x"} and all(r["dt_s"] > 0 and r["vi"] >= 0 for r in runs)
    a, b = (r["k_est"] for r in runs if r["workload"] == "embeddings" and r["algo"] == "tme")
    assert a == b and all(r["k_est"] <= 50 for r in runs if r["algo"] == "x")
    planted = [r for r in runs if r["workload"] == "mix10_4d" and r["algo"] != "x"]
    assert np.mean([r["dk"] for r in planted]) < 1.0


def test_small_clusters_are_ended_by_workers(spark, sf, monkeypatch):
    """A search in one table pass per step hands clusters that fit to workers; all rows keep a nearest centroid and nothing stays open."""
    m = gen.mixture("mix5_2d")
    rows = pts.cut(gen.rows(spark, sf, m), "points")
    n, batches, real = rows.count(), [], sp.two_means_batch
    monkeypatch.setattr(sp, "two_means_batch", lambda *a: batches.append(1) or real(*a))
    whole = sp.g_means(rows, m.features, "point_id", local_rows=n).groups[0]
    assert not batches and all(r[2] for r in whole) and [r[0] for r in whole] == list(range(len(whole)))
    x = rows.select(*m.features).toPandas().to_numpy()
    c, _ = sp.g_search(x[np.lexsort(x.T[::-1])], None, global_refine=False)
    assert np.allclose(sorted(map(tuple, c)), sorted(tuple(r[1]) for r in whole))
    parts = sp.g_means(rows, m.features, "point_id", rounds=6, local_rows=n // 2).groups[0]
    assert batches and all(r[2] for r in parts) and len({r[0] for r in parts}) == len(parts) >= 5
    with pytest.raises(ValueError, match="bounds"):
        sp.g_means(rows, m.features, "point_id", k_max=5, local_rows=n)


def test_ablations_make_the_leaves_once(spark, sf, monkeypatch):
    import __spark_entry__ as entry

    calls, real = [], li.init_leaves
    monkeypatch.setattr(li, "init_leaves", lambda *a, **k: calls.append(1) or real(*a, **k))
    assert entry.queries()["m11_ablations"](spark, sf).count() == 5 and len(calls) == 1
    rows, f = ex.workload(spark, sf, "mix5_2d")
    one = est.TreeMergeEstimator(25)
    leaves = one.leaves(rows, f)
    first, again = one.merged(leaves), one.fit(rows, f)
    assert first.k == one.merged(leaves).k == again.k and np.allclose(first.boxes.g, again.boxes.g)


def test_nearest_works_in_small_blocks():
    import tracemalloc

    rng = np.random.default_rng(3)
    x = rng.normal(0, 9, (60_000, 4))
    c = np.concatenate([x[:120], x[:1]])
    tracemalloc.start()
    label = km.nearest(x, c)
    peak = tracemalloc.get_traced_memory()[1]
    tracemalloc.stop()
    assert peak < 4e6  # the labels and a block
    want = np.concatenate([((x[i : i + 1000, None] - c[None]) ** 2).sum(axis=2).argmin(axis=1) for i in range(0, len(x), 1000)])
    assert (label == want).all() and label[0] == 0
    assert len(km.nearest(x[:0], c)) == 0 and (km.nearest(np.array([[1, 2], [8, 9]]), np.array([[1, 2], [9, 9]])) == [0, 1]).all()


def test_large_workloads_are_spread_over_tasks(spark, monkeypatch):
    """Beyond BLOCK_ROWS no task gets all points of a workload, copies of a point are one row, and each run finds what it finds in one task."""
    points = ex.blocks(spark, "/root/testdata/sf0.001", ["mix10_4d", "events"])
    # The third method's score of a region of one point hangs on rounding, so it gets no copies here.
    cases = [(points, ex.METHODS), (points.unionByName(points), ex.METHODS[:2])]
    measures = ["workload", "algo", "n", "k_real", "k_est", "stopped"]
    find = lambda: [sorted((*[r[m] for m in measures], round(r["vi"], 6)) for r in local.grid(p, m).collect()) for p, m in cases]
    whole, calls, real = find(), [], spread.runs_of
    monkeypatch.setattr(spread, "runs_of", lambda *a, **k: calls.append(1) or real(*a, **k))
    monkeypatch.setattr(local, "BLOCK_ROWS", 500)
    assert find() == whole and len(calls) == 4 and [len(w) for w in whole] == [6, 4]


def test_normality_by_ranges_decides_as_the_statistic():
    rng = np.random.default_rng(5)
    zs = [rng.normal(2, 3, 5000), rng.exponential(1, 3000), np.repeat(np.round(rng.normal(0, 1, 400), 1), 3), rng.normal(0, 1, 9), np.full(20, 4.0)]
    for z in zs:
        a, (value, w) = stats.ad_statistic(z), np.unique(z, return_counts=True)
        for critical in (a * (1 - 1e-5) - 1e-6, a * (1 + 1e-5) + 1e-6):
            assert spread.look_normal(spread.Peers(), [value], [w.astype(float)], critical)[0] == (a <= critical or a == 0.0)


def test_w06_is_spread_and_whole(spark, sf, monkeypatch):
    import __spark_entry__ as entry

    calls, real = [], spread.runs_of
    monkeypatch.setattr(spread, "runs_of", lambda *a, **k: calls.append(1) or real(*a, **k))
    monkeypatch.setattr(local, "BLOCK_ROWS", 1000)
    r = entry.queries()["w06_lineitem"](spark, sf).collect()
    n = pts.table(spark, sf, "lineitem").count()
    assert len(calls) == 1 and [(x["workload"], x["algo"], x["n"], x["sound"]) for x in r] == [("lineitem", "tme", n, True)]


def test_text_measures_are_made_once(spark, sf):
    """Scaling, nulls and the runs read columns; the texts are taken apart in one pass."""
    rows, f = pts.points(spark, sf, "documents")
    plan = rows._jdf.queryExecution().optimizedPlan().toString()
    assert "regexp_replace" not in plan and "split(" not in plan and len(f) == len(pts.TEXT)
    texts = pts.table(spark, sf, "documents").where("text <> ''").count()
    assert rows.count() == texts


def test_chunks_meet_every_centroid_that_can_be_nearest():
    rng = np.random.default_rng(6)
    x = np.concatenate([rng.normal(m, 1, (3000, 4)) for m in (0, 12, 30)] + [rng.normal(0, 200, (20, 4))])
    c = x[rng.integers(0, len(x), 150)]
    for label in (km.nearest(x, c), rng.integers(0, 7, len(x)), np.zeros(len(x), int)):
        assert (spread.Near(x, label, 256).labels(c) == km.nearest(x, c)).all()
    w = rng.integers(1, 4, len(x)).astype(float)
    some = spread.lloyd(spread.Peers(), x, w, c, 6, 1e-9)[0]
    assert np.allclose(some, km.lloyd(np.repeat(x, w.astype(int), axis=0), c, 6, 1e-9)[0])


@pytest.mark.parametrize("block", [10**6, 100])
def test_w04_counts_texts_and_languages_as_its_sql(spark, sf, tmp_path, monkeypatch, block):
    """Empty texts are no points, and rows without a language are of the language of no name."""
    import __spark_entry__ as entry
    import duckdb

    rows = pts.table(spark, sf, "documents")
    odd = [(f"{10**7 + i}", text, lang) for i, (text, lang) in enumerate([("", "en"), (None, "en"), ("", None), ("some words", None), ("more words", ""), (" ", "xx"), ("\n\n", "xx")])]
    odd = spark.createDataFrame(odd, "doc_id string, text string, lang string").withColumn("doc_id", F.col("doc_id").cast(rows.schema["doc_id"].dataType))
    rows.unionByName(odd, allowMissingColumns=True).write.parquet(f"{tmp_path}/documents.parquet")
    monkeypatch.setattr(local, "BLOCK_ROWS", block)
    got = sorted(map(tuple, entry.queries()["w04_documents"](spark, str(tmp_path)).collect()))
    con = duckdb.connect()
    con.execute(f"CREATE VIEW documents AS SELECT * FROM '{tmp_path}/documents.parquet/*.parquet'")
    assert got == sorted(con.execute(entry.oracle_sql()["w04_documents"]).fetchall())


def test_labels_are_kept_while_centroids_move_and_come():
    """Against all centroids measured anew; far fewer distances than rows x centroids are held at once."""
    import tracemalloc

    rng = np.random.default_rng(7)
    x = np.concatenate([rng.normal(m, 1, (20_000, 2)) for m in (0, 5, 40)] + [rng.normal(0, 300, (50, 2))])
    x = x[spread.near_order(x)]
    c = x[rng.integers(0, len(x), 3000)]
    tracemalloc.start()
    near = spread.Near(x)
    for step in (0.0, 3.0, 0.3, 1e-3, 0.0):
        c = c + step * rng.normal(0, 1, c.shape) * (rng.random((len(c), 1)) < 0.5)
        c = np.concatenate([c, x[rng.integers(0, len(x), 40)]])
        before = near.label.copy()
        rows, was = near.to(c)
        assert (near.label == km.nearest(x, c)).all() and (was == before[rows]).all() and set(np.flatnonzero(near.label != before)) == set(rows)
    peak = tracemalloc.get_traced_memory()[1]
    tracemalloc.stop()
    assert peak < 8 * len(c) * len(c)
    assert (near.labels(c[:50]) == km.nearest(x, c[:50])).all()


@pytest.mark.parametrize("refine", [True, False])
def test_spread_search_finds_the_clusters_of_one_task(refine):
    rng = np.random.default_rng(8)
    x = np.concatenate([rng.normal(m, 1, (4000, 2)) for m in ([0, 0], [2.5, 0.5], [1, 3])])
    x = x[spread.near_order(x)]
    want, label = sp.g_search(x, global_refine=refine)
    got, mine = spread.g_search(spread.Peers(), x, np.ones(len(x)), refine=refine)
    assert len(got) == len(want) >= 3 and np.allclose(sorted(map(tuple, got)), sorted(map(tuple, want))) and (np.bincount(mine) == np.bincount(label)).all()


def test_b08_is_spread_and_whole(spark, sf, monkeypatch):
    """Beyond BLOCK_ROWS no pass of g_means is made; the clusters of all tasks hold all rows and every centroid is accepted."""
    import __spark_entry__ as entry

    want = [tuple(r) for r in entry.queries()["b08_g_search"](spark, sf).collect()]
    monkeypatch.setattr(local, "BLOCK_ROWS", 500)
    monkeypatch.setattr(sp, "g_means", None)
    got = [tuple(r) for r in entry.queries()["b08_g_search"](spark, sf).collect()]
    assert got == want and got[0][-2:] == (0, "")


def test_components_are_drawn_once_a_row(spark, sf):
    """The draw that picks a row's component is not repeated in a condition for each component, and picks as these would."""
    m = gen.mixture("mix80_4d")
    rows = gen.rows(spark, sf, m)
    assert rows._jdf.queryExecution().optimizedPlan().toString().count("md5(") < 20
    u = F.conv(F.substring(F.md5(F.concat(F.lit("u0:"), F.col("point_id").cast("string"))), 1, 8), 16, 10).cast("bigint").cast("double") / 2.0**32
    got = rows.select("label", u.alias("u")).toPandas()
    assert (got.label == np.searchsorted(np.array(m.ends[:-1]), got.u, "right")).all() and got.label.nunique() > 70
