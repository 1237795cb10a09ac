"""The engine on Spark: against planted truth, brute force and SQL."""

import duckdb
import numpy as np
import pytest
from pyspark.sql import functions as F

import __spark_entry__ as entry
from autok.operators import boxes as bx
from autok.operators import kdtree as kt
from autok.operators import kmeans as km
from autok.operators import leafinit as li
from autok.operators import metrics as mt
from autok.operators import merge as mg
from autok.operators import splitting as sp
from autok.plans import estimate as est
from autok.plans.ml import TreeMerge
from autok.sources import generator as gen
from autok.sources import points as pts

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


@pytest.fixture(scope="module")
def mix(spark):
    m = gen.mixture("mix5_2d")
    return gen.rows(spark, "/root/testdata/sf0.01", m).persist(), m


def test_planted_rows_equal_in_sql(spark, sf):
    for name in ("mix5_2d", "mix10_4d"):
        m = gen.mixture(name)
        con = duckdb.connect()
        con.execute(f"CREATE VIEW {m.table} AS SELECT * FROM '{sf}/{m.table}.parquet'")
        assert sorted(map(tuple, gen.rows(spark, sf, m).collect())) == sorted(con.sql(gen.sql(m)).fetchall())


def test_exact_tree_equals_local_tree(mix):
    rows, m = mix
    x = rows.select(*m.features).toPandas().to_numpy()
    a = kt.build_tree(rows, m.features)
    b = kt.build_local(x, m.features, 2 * 0.10 * len(x), np.log2(len(x)))
    assert a.nodes.keys() == b.nodes.keys() and all(a.nodes[i].n == b.nodes[i].n and a.nodes[i].sv == b.nodes[i].sv for i in a.nodes)
    got = kt.route(rows, a).groupBy("leaf_id").count().collect()
    assert {r["leaf_id"]: r["count"] for r in got} == {i: a.nodes[i].n for i in a.leaves}
    sampled = kt.build_tree(rows, m.features, mode="sample", sample_rows=3000, id_col="point_id")
    assert sum(sampled.nodes[i].n for i in sampled.leaves) == len(x) == sampled.nodes[1].n


def test_native_and_arrow_assignment_agree(mix):
    rows, m = mix
    c = np.array(m.means)
    both = km.assign_grouped(rows.withColumn("a", km.assign_native([F.col("f0"), F.col("f1")], c)), m.features, {0: (list(range(5)), c)}, out="b")
    assert both.where("a <> b").count() == 0


def test_fold_equals_direct_summary(mix):
    rows, m = mix
    folded = bx.fold(bx.summarize(rows, ["label"], m.features).withColumn("one", F.lit(1)), ["one"], 2).first()
    direct = bx.summarize(rows.withColumn("one", F.lit(1)), ["one"], m.features).first()
    assert folded["n"] == direct["n"] and folded["sse"] == pytest.approx(direct["sse"], rel=1e-9)


@pytest.mark.parametrize("name,most_dk,most_vi", [("mix5_2d_apart", 0.2, 0.3), ("mix5_2d", 0.47, 1.2)])
def test_estimator_on_planted_truth(spark, name, most_dk, most_vi):
    m = gen.mixture(name)
    rows = gen.rows(spark, "/root/testdata/sf0.01", m)
    model = est.TreeMergeEstimator(25).fit(rows, m.features)
    labelled = model.transform(rows)
    v = mt.vi(labelled, "label", "cluster").first()["vi"]
    assert abs(model.k - 5) / 5 <= most_dk and v <= most_vi
    sizes = {r["cluster"]: r["count"] for r in labelled.groupBy("cluster").count().collect()}
    assert sizes == {j: int(n) for j, n in enumerate(model.boxes.n)}


def test_fewer_passes_than_the_baselines(mix):
    rows, m = mix
    model = est.TreeMergeEstimator(25).fit(rows, m.features)
    count = sp.Counters()
    state = sp.g_means(rows, m.features, "point_id", k_max=40, count=count, rounds=4)
    assert model.counters.passes < count.passes and 2 <= len(state.groups[0]) <= 80


def test_model_round_trip_and_pipeline_stage(spark, mix, tmp_path):
    rows, m = mix
    model = TreeMerge(kMax=25.0, inputCols=m.features).fit(rows)
    model.save(str(tmp_path / "m"))
    again = est.Model.load(spark, str(tmp_path / "m"))
    a, b = (t.transform(rows).groupBy("cluster").count().collect() for t in (model, again))
    assert sorted(a) == sorted(b)


def test_merge_on_workers_equals_merge_on_driver(mix):
    rows, m = mix
    tree = kt.build_tree(rows, m.features)
    routed = kt.route(rows, tree)
    table = li.leaf_boxes(routed, tree, li.init_leaves(routed, tree, 25)).persist()
    found = sorted(table.collect(), key=lambda r: (r["leaf_id"], r["cluster"]))
    lists = {i: bx.Boxes.of([r for r in found if r["leaf_id"] == i], lambda r: ((r["leaf_id"], r["cluster"]),)) for i in tree.leaves}
    here = mg.merge_tree(lists, tree, 0.2)
    there = mg.merge_tree_distributed(table, tree, 2, 0.2).collect()
    assert sorted(here.n.tolist()) == sorted(r["n"] for r in there)


def test_features_are_validated(spark, sf):
    with pytest.raises(TypeError):
        pts.assemble(pts.table(spark, sf, "part"), pts.FeatureSpec(("p_name",), "p_partkey"))
    odd = spark.createDataFrame([(1, 1.0), (2, None), (3, float("nan"))], "id int, v double")
    assert pts.assemble(odd, pts.FeatureSpec(("v",), "id", nulls="drop")).count() == 1
    assert pts.assemble(odd, pts.FeatureSpec(("v",), "id", nulls="mean")).where("f0 = 1").count() == 3
    with pytest.raises(Exception):
        pts.assemble(odd, pts.FeatureSpec(("v",), "id")).collect()
    with pytest.raises(ValueError):
        est.TreeMergeEstimator(5).fit(spark.createDataFrame([], "point_id int, a double"), ["a"])
    same = spark.createDataFrame([(i, 2.0, 3.0) for i in range(40)], "point_id int, a double, b double")
    assert est.TreeMergeEstimator(5).fit(same, ["a", "b"]).k == 1


QUICK = "g02_box_summary g06_union_sse m05_mergeable m06_adapt_th t05_three_levels t07_route k03_update b01_bic_1_vs_2 b07_anderson_darling r03_nearest_large q04_vi q09_rand_index w11_rfm s05_mixture_data_source p04_scaling j04_range_join j07_as_of_join a05_rollup v03_frames f04_arrays x01_recursive_tree y01_arrow_scalar e05_sql_functions z02_tumbling z05_box_state".split()


@pytest.mark.parametrize("name", QUICK)
def test_query_equals_sql(spark, sf, name):
    con = duckdb.connect()
    for t in TABLES:
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{sf}/{t}.parquet'")
    df, rel = entry.queries()[name](spark, sf), con.sql(entry.oracle_sql()[name])
    cols = sorted(df.columns)
    assert cols == sorted(rel.columns)
    clean = lambda rows: sorted((tuple(round(v, 4) + 0.0 if isinstance(v, float) else v for v in r) for r in rows), key=str)
    assert clean(df.select(*cols).collect()) == clean(rel.select(", ".join(f'"{c}"' for c in cols)).fetchall())


def test_entry_runs(spark):
    assert entry.entry(spark).count() > 0


def test_table_function_reads_every_row(spark, sf):
    from autok.queries import relational

    n = gen.rows(spark, sf, gen.mixture("mix5_2d")).count()
    assert sum(r["n"] for r in relational.y03_table_function(spark, sf).collect()) == n
