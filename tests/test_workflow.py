import math
import random

import pytest
from pyspark.sql import functions as F

from pairforge.operators import accuracy, clusters, features, labels, matchers, rules
from pairforge.operators.components import connected_components
from pairforge.plans import fixtures as X
from pairforge.plans import workflow as W
from pairforge.plans import workloads

PAIR = ["l_id", "r_id"]


def ids(df):
    return {tuple(x) for x in df.select(*PAIR).collect()}


@pytest.fixture(scope="module")
def late(spark, sf):
    got, l, r, gold = workloads._late(spark, sf, True)
    return got, l, r, gold


def test_patch_conserves_counts(late):
    got, *_ = late
    steps = {x.decided_by: x.n for x in accuracy.by_step(got.matches).collect()}
    assert steps.pop(None) == sum(steps.values()) == got.matches.count()
    assert not ids(got.sure) & ids(got.learned)


def test_shape_of_accuracy(spark, sf):
    rows = {x.matcher: x for x in workloads.QUERIES["workflow_accuracy"](spark, sf).collect()}
    assert rows["incumbent"].p == 1 and rows["incumbent"].r < 0.5
    assert rows["learned"].r > rows["incumbent"].r + 0.3
    assert rows["learned_negative"].p >= rows["learned"].p and rows["learned_negative"].r <= rows["learned"].r


def test_negative_rule_never_touches_sure_pairs(late):
    got, *_ = late
    assert not ids(got.flipped) & ids(got.sure)


def test_extra_patch_equals_rerun_with_the_same_model(spark, late):
    got, l, r, _ = late
    again = W.patched(l, l.limit(0), r, None, workloads.ALL, X.negative_conditions(), model=got.model)
    assert ids(again.matches) == ids(got.matches)


def test_newest_workflow_wins(spark):
    a = spark.createDataFrame([(1, 1, 1, "old", 1), (2, 2, 1, "old", 1)], "l_id long, r_id long, prediction int, decided_by string, version int")
    b = spark.createDataFrame([(1, 1, 0, "new", 2)], a.schema)
    assert {(x.l_id, x.prediction, x.decided_by) for x in W.combine(a, b).collect()} == {(1, 0, "new"), (2, 1, "old")}
    assert ids(W.combine(a, b.limit(0))) == ids(a)


def test_workflow_graph():
    w = W.Workflow.define([W.Step("b", ("a",), lambda a: a + 1), W.Step("a", ("x",), lambda x: x * 2), W.Step("never", ("b",), lambda b: 1 / 0)])
    assert w.run({"x": 3}, "b") == {"b": 7}
    p = w.patch(W.Step("b", ("a",), lambda a: a + 10))
    assert p.run({"x": 3}, "b") == {"b": 16} and {s.name: s.version for s in p.steps}["b"] == 2
    assert w.next_step(["a"]) == ["b"]
    with pytest.raises(ValueError):
        W.Workflow.define([W.Step("a", ("b",), id), W.Step("b", ("a",), id)])


def test_route(spark):
    d = spark.createDataFrame([(1, 1), (2, None), (3, 0)], "rid long, q int")
    got = W.route(d, F.col("q") == 1, lambda x: x.withColumn("s", F.lit("a")), lambda x: x.withColumn("s", F.lit("b")))
    assert {(x.rid, x.s) for x in got.collect()} == {(1, "a"), (2, "b"), (3, "b")}


def test_rule_language_roundtrip(spark):
    r = rules.Rule.any_of(rules.Cmp("x", ">=", 0.5), rules.Rule.all_of(rules.Cmp("y", "is_null"), rules.Cmp("x", "<", 0.1)), name="n", positive=False)
    assert rules.Rule.from_json(r.to_json()) == r
    d = spark.createDataFrame([(0.6, 1.0), (0.05, None), (None, None)], "x double, y double")
    assert [x[0] for x in d.select(r.to_column()).collect()] == [True, True, False]


def test_labels_log(spark, tmp_path):
    store = labels.LabelStore(spark, str(tmp_path / "log"))
    rows = spark.createDataFrame([(1, 1, "a", 1, "No"), (2, 2, "a", 1, "Unsure"), (3, 3, "a", 1, "Yes")], labels.LOG_SCHEMA)
    store.add(rows)
    store.add(spark.createDataFrame([(1, 1, "b", 2, "Yes")], labels.LOG_SCHEMA))
    assert {(x.l_id, x.label) for x in store.current().collect()} == {(1, "Yes"), (2, "Unsure"), (3, "Yes")}
    assert {(x.l_id, x.y) for x in labels.usable(store.log()).collect()} == {(1, 1), (3, 1)}
    assert labels.revise(rows, spark.createDataFrame([(2, 2, "c", "No")], "l_id long, r_id long, annotator string, label string")).agg(F.max("round")).first()[0] == 2


def test_sampling_is_stable(spark):
    c = spark.range(1000).select(F.col("id").alias("l_id"), (F.col("id") * 3).alias("r_id"))
    a = ids(labels.sample_pairs(c, 50, 5))
    assert a == ids(labels.sample_pairs(c.repartition(7), 50, 5)) and len(a) == 50
    more = labels.sample_pairs(c, 50, 5, exclude=labels.sample_pairs(c, 50, 5))
    assert not ids(more) & a


def test_planted_label_errors_rank_high(spark):
    rng = random.Random(0)
    rows = []
    for i in range(120):
        y = i % 2
        rows.append((i, i, y if i not in (10, 11) else 1 - y, y + rng.gauss(0, 0.05), rng.random()))
    h = spark.createDataFrame(rows, "l_id long, r_id long, y int, f double, noise double")
    got = {x.l_id for x in labels.debug_labels_loo(h, ["f", "noise"]).collect()}
    assert {10, 11} <= got and len(got) <= 6


def test_learners_and_compiled_forms(spark):
    rng = random.Random(1)
    rows = [(i, i, int(a + b > 1), a, b) for i in range(200) for a, b in [(rng.random(), rng.random())]]
    h = spark.createDataFrame(rows, "l_id long, r_id long, y int, a double, b double")
    for kind in (*matchers.SIX, "gbt", "mlp"):
        m = matchers.train(h, kind, ["a", "b"])
        got = m.predict(h)
        assert got.where("prediction = y").count() > 170, kind
        if kind in ("decision_tree", "logistic", "svm", "linear"):
            assert got.withColumn("c", matchers.to_column(m)).where("c <> prediction").count() == 0
    tree = matchers.train(h, "decision_tree", ["a", "b"])
    assert h.withColumn("s", F.expr(matchers.to_sql(tree))).where(F.col("s") != matchers.to_column(tree)).count() == 0
    assert matchers.explain_tree(tree, {"a": 0.9, "b": 0.9})[-1] == "prediction 1"


def test_each_pair_is_tested_once(spark):
    h = spark.range(200).select(F.col("id").alias("l_id"), F.col("id").alias("r_id"))
    n = h.withColumn("f", matchers.fold_of(5, 7)).groupBy("f").count().collect()
    assert len(n) == 5 and sum(x["count"] for x in n) == 200


def test_fold_mean_is_not_f1_of_means(spark):
    f = spark.createDataFrame([("m", 0, 1.0, 0.5, 2 / 3), ("m", 1, 0.5, 1.0, 2 / 3)], "matcher string, fold int, p double, r double, f1 double")
    x = matchers.cv_summary(f).first()
    assert x.f1 == pytest.approx(2 / 3) and x.f1_of_means == pytest.approx(0.75)


def test_imputation(spark):
    d = spark.createDataFrame([(1.0,), (None,), (3.0,)], "x double")
    assert [x[0] for x in features.apply_impute(d, features.fit_impute(d, ["x"])).collect()] == [1, 2, 3]
    assert features.fit_impute(d.where("x > 9"), ["x"]) == {"x": 0.0}


def test_published_points_and_widths():
    """Fractions that fit the published intervals' middles, and their widths with about two thirds of a standard error."""
    z = 0.68
    for k, n, lo, hi in [(91, 117, 75.2, 80.3), (91, 92, 98.1, 99.6), (63, 92, 65.1, 71.8), (88, 90, 96.7, 98.8), (88, 92, 94.2, 97.05), (53, 64, 79.6, 86.01), (53, 54, 96.8, 99.42), (31, 54, 52.7, 62.07)]:
        q = k / n
        assert abs(100 * q - (lo + hi) / 2) < 0.11
        assert abs(100 * accuracy.half_width(q, n, 1e9, z, False) - (hi - lo) / 2) < 0.5


def test_intervals():
    assert accuracy.interval(10, 10, 1000)[1:] == (1.0, 1.0)
    q, lo, hi = accuracy.interval(10, 10, 1000, method="wilson")
    assert lo < 1 and hi == 1
    w = [accuracy.interval(n * 8 // 10, n, 1e9)[2] - accuracy.interval(n * 8 // 10, n, 1e9)[1] for n in (50, 100, 400)]
    assert w[0] > w[1] > w[2]
    assert accuracy.labels_for_width(0.5, 0.1) == math.ceil(0.25 * (2 * 1.959964 / 0.1) ** 2)


def test_interval_coverage():
    rng = random.Random(3)
    pop = [1] * 700 + [0] * 300
    hit = 0
    for _ in range(400):
        k = sum(rng.sample(pop, 100))
        _, lo, hi = accuracy.interval(k, 100, 1000)
        hit += lo <= 0.7 <= hi
    assert 0.91 <= hit / 400 <= 0.99


def test_prf(spark):
    a = spark.createDataFrame([(1, 1), (2, 2), (3, 3)], "l_id long, r_id long")
    b = spark.createDataFrame([(1, 1), (4, 4)], "l_id long, r_id long")
    x = accuracy.prf(a, b).first()
    assert (x.n_pred, x.n_gold, x.n_both) == (3, 2, 1) and x.p == pytest.approx(1 / 3) and x.r == 0.5 and x.f1 == pytest.approx(0.4)


def test_unsure_labels_do_not_count(spark):
    e = spark.createDataFrame([(i, i) for i in range(10)], "l_id long, r_id long")
    log = spark.createDataFrame([(0, 0, "a", 1, "Yes"), (1, 1, "a", 1, "Unsure"), (2, 2, "a", 1, "No")], labels.LOG_SCHEMA)
    x = accuracy.estimate_accuracy(log, {"m": e}, e).first()
    assert (x.n_labels, x.n_p, x.n_a, x.n_t) == (2, 2, 1, 1)


def test_cardinality_and_one_to_one(spark):
    m = spark.createDataFrame([(1, 1, 0.9), (2, 2, 0.5), (2, 3, 0.8), (4, 5, 0.1), (6, 5, 0.2)], "l_id long, r_id long, score double")
    kinds = {x.kind: x.n_pairs for x in clusters.cardinality(m).collect()}
    assert kinds == {"1:1": 1, "1:n": 2, "n:1": 2}
    assert ids(clusters.one_to_one(m)) == {(1, 1), (2, 3), (6, 5)}
    assert ids(clusters.one_to_one_greedy(m)) == {(1, 1), (2, 3), (6, 5)}


@pytest.mark.parametrize("seed", [1, 2])
def test_components(spark, seed):
    rng = random.Random(seed)
    edges = [(rng.randrange(60), rng.randrange(60)) for _ in range(45)] + [(100 + i, 101 + i) for i in range(40)] + [(None, 3)]
    root = {}

    def find(x):
        while root.setdefault(x, x) != x:
            x = root[x]
        return x

    for a, b in edges:
        if a is not None and a != b:
            x, y = sorted((find(a), find(b)))
            root[y] = x
    got = {x.node: x.root for x in connected_components(spark.createDataFrame(edges, "a long, b long")).collect()}
    assert got == {n: find(n) for n in root}
    assert connected_components(spark.createDataFrame([], "a long, b long")).count() == 0


def test_cross_check_and_agreement(spark):
    a = spark.createDataFrame([(1, 1, "a", 1, "Yes"), (2, 2, "a", 1, "No")], labels.LOG_SCHEMA)
    b = spark.createDataFrame([(1, 1, "b", 1, "Yes"), (2, 2, "b", 1, "Yes")], labels.LOG_SCHEMA)
    assert [(x.l_id, x.label_a, x.label_b) for x in labels.cross_check(a, b).collect()] == [(2, "No", "Yes")]
    assert labels.agreement(a, a).first().kappa == 1


def test_label_batches_as_csv(spark, tmp_path):
    pairs = spark.createDataFrame([(1, 2), (3, 4), (5, 6)], "l_id long, r_id long")
    labels.export_batch(pairs, str(tmp_path / "out"))
    assert spark.read.option("header", True).csv(str(tmp_path / "out")).columns == ["l_id", "r_id", "label"]
    (tmp_path / "in.csv").write_text("l_id,r_id,label\n1,2,yes\n3,4, UNSURE \n5,6,\n")
    got = labels.import_batch(spark, str(tmp_path / "in.csv"), "a", 2)
    assert {(r.l_id, r.label, r.round) for r in got.collect()} == {(1, "Yes", 2), (3, "Unsure", 2)}
    (tmp_path / "bad.csv").write_text("l_id,r_id,label\n1,2,maybe\n")
    with pytest.raises(ValueError):
        labels.import_batch(spark, str(tmp_path / "bad.csv"), "a", 2)


def test_candidates_among_agrees_with_the_candidate_set(spark):
    from pairforge.operators.rules import SureRule
    from pairforge.plans import workflow as W

    ts = ["a b", "a b c d", "c d e f g", "a", "", None, "x y z", "x y q r s t", "A B"]
    t = spark.createDataFrame([(i, x, str(i % 4)) for i, x in enumerate(ts)], "rid long, title string, code string")
    rule = SureRule("code", lambda: t["code"], "code")
    every = t.select(t.rid.alias("l_id")).crossJoin(t.select(t.rid.alias("r_id")))
    for sure in ([], [rule]):
        want = {(x.l_id, x.r_id) for x in W.candidates_of(t, t, sure).collect()}
        assert {(x.l_id, x.r_id) for x in W.candidates_among(every.union(every), t, t, sure).collect()} == want and len(want) > 9


def test_estimates_list_no_candidates_and_equal_those_of_listed_sets(spark, sf, late, monkeypatch):
    got, l, r, gold = late
    sure = got.sure.select(*PAIR)
    preds = {"incumbent": sure, "learned": sure.unionByName(got.learned.select(*PAIR)).unionByName(got.flipped.select(*PAIR)), "learned_negative": got.matches}
    e = accuracy.consolidate({"c": got.candidates, **preds})
    log = labels.SimulatedAnnotator("a", gold, X.unsure_pairs(l, r, gold)).label(labels.sample_pairs(e, 3000, 23), 1)
    monkeypatch.setattr(W, "candidates_of", None)
    for method in ("normal", "wilson"):
        want = accuracy.estimate_accuracy(log, preds, e, method=method).collect()
        assert any(x.n_p < x.n_labels and 0 < x.p < 1 for x in want)
        for x, y in zip(workloads._estimate(spark, sf, 3000, method).collect(), want, strict=True):
            assert tuple(x)[:5] == tuple(y)[:5] and tuple(x)[5:] == pytest.approx(tuple(y)[5:], abs=1e-8)


def test_populations_are_counted_where_an_interval_has_a_width(spark):
    y = spark.createDataFrame([(i, i, int(i < 6)) for i in range(10)], "l_id long, r_id long, y int")
    asked = []

    def size(name, n):
        return lambda: asked.append(name) or n

    preds = {"some": y.where("l_id in (4, 5, 6)"), "all_true": y.where("l_id < 6"), "none": y.limit(0)}
    run = lambda **more: {x.matcher: x for x in accuracy.estimate_sampled(y, preds, {k: size(k, 30) for k in preds}, size("e", 100), **more).collect()}
    x = run()
    assert asked == ["some", "e"]
    assert (x["some"].p, x["some"].p_lo, x["some"].p_hi) == accuracy.interval(2, 3, 30) and (x["some"].r, x["some"].r_lo, x["some"].r_hi) == accuracy.interval(2, 6, 60)
    assert (x["all_true"].p, x["all_true"].p_lo, x["all_true"].p_hi) == accuracy.interval(6, 6, 30) and math.isnan(x["none"].p)
    asked.clear()
    run(method="wilson")
    assert asked == []
