"""Features, clustering, fingerprints, class profiles, scores."""

import itertools

import numpy as np
import pytest
from pyspark.sql import functions as F

from tidemark.functions.histograms import hist_distance
from tidemark.operators import cluster, discretize, features, measures, profile, score
from tidemark.params import ProfileParams


def seg_frame(spark, xs, entity="a"):
    return spark.createDataFrame([(entity, 0, i + 1, float(v)) for i, v in enumerate(xs)], "entity_id string, seg_id int, seq long, value double")


def test_shape_features_by_hand(spark):
    xs = [0, 3, 1, 5, 0, 2, -1]  # crests 3, 5, 2; troughs 1, 0, -1; distances 2, 5, 3; ratios 2.5, 0.6
    r = features.shape_features(seg_frame(spark, xs)).first()
    assert (r["ct_mean"], r["ct_min"], r["ct_max"], r["ct_median"]) == (1.55, 0.6, 2.5, 1.55)
    assert r["ct_var"] == pytest.approx(0.9025) and r["ct_iqr"] == pytest.approx(0.95)
    assert r["peak_rate"] == pytest.approx(3 / 7, abs=1e-6)
    assert r["trend"] == pytest.approx(np.corrcoef(range(7), xs)[0, 1], abs=1e-6)


def test_neutral_features(spark):
    for xs in ([4], [4, 4, 4], [1, 2]):
        r = features.shape_features(seg_frame(spark, xs)).first()
        assert (r["ct_mean"], r["ct_var"], r["ct_min"], r["ct_max"], r["ct_iqr"], r["ct_median"], r["peak_rate"]) == (1, 0, 1, 1, 0, 1, 0)
    assert features.shape_features(seg_frame(spark, [4, 4, 4])).first()["trend"] == 0
    assert tuple(features.moment_features(seg_frame(spark, [4, 4])).first())[2:] == (4, 0, 0, 0, 0)


def test_moments(spark):
    x = np.array([1.0, 2.0, 2.5, 7.0, 11.0])
    r = features.moment_features(seg_frame(spark, x)).first()
    d, sd = x - x.mean(), x.std()
    assert [r["m1"], r["m2"], *(r[f"m{k}"] for k in (3, 4, 5))] == pytest.approx([x.mean(), x.var(), *((d**k).mean() / sd**k for k in (3, 4, 5))], abs=1e-4)


def test_moments_equal_a_pandas_aggregate(spark):
    from tidemark.operators.arrow import checked_moments

    seg = seg_frame(spark, [1.0, 2.0, 2.5, 7.0, 11.0]).unionByName(seg_frame(spark, [3.0, 3.0], "b"))
    own = {r["entity_id"]: round(r["m2"], 4) for r in features.moment_features(seg).collect()}
    assert {r["entity_id"]: r["var"] for r in checked_moments(seg).collect()} == pytest.approx(own)


def test_codes_and_sketches(spark):
    df = spark.range(1, 1001).select(F.lit("a").alias("entity_id"), F.col("id").cast("int").alias("seg_id"), F.col("id").cast("double").alias("x"))
    cuts = discretize.fit_cutoffs(df, ["x"])
    r = cuts.first()
    assert (r["q1"], r["q2"], r["q3"]) == (250.75, 500.5, 750.25)
    codes = discretize.discretize(df, cuts, ["x"])
    assert dict(codes.groupBy("c1").count().collect()) == {1: 250, 2: 250, 3: 250, 4: 250}
    rough = discretize.discretize(df, discretize.fit_cutoffs(df, ["x"], exact=False), ["x"]).withColumnRenamed("c1", "k")
    assert codes.join(rough, "seg_id").where("c1 <> k").count() <= 30
    state, _ = discretize.update_cutoffs(discretize.sketch(df.where("x <= 500"), ["x"]), df.where("x > 500"), ["x"], 2)
    assert state.count() == 1


def slow_linkage(points, q):
    groups = [[i] for i in range(len(points))]
    while len(groups) > q:
        a, b = min(itertools.combinations(range(len(groups)), 2), key=lambda ab: max(np.linalg.norm(points[i] - points[j]) for i in groups[ab[0]] for j in groups[ab[1]]))
        groups[a] += groups.pop(b)
    return {frozenset(g) for g in groups}


def test_complete_linkage_equals_the_cubic_loop():
    rng = np.random.default_rng(3)
    for n in (2, 5, 14):
        points = rng.random((n, 3))
        merges = cluster.dendrogram(points, np.ones(n))
        for q in range(1, n + 1):
            of = cluster.cut(n, merges, q)
            assert {frozenset(i for i in range(n) if of[i] == k) for k in set(of)} == slow_linkage(points, q)


def test_linkage_weights_and_cover(spark):
    rows = [("a", i, *c) for i, c in enumerate([(0, 0)] * 3 + [(0, 1)] + [(5, 5)] * 2 + [(5, 4)])]
    coded = spark.createDataFrame(rows, "entity_id string, seg_id int, c1 int, c2 int")
    assert np.allclose(sorted(cluster.complete_linkage(coded, ["c1", "c2"], 2)), [[0, 0.25], [5, 14 / 3]])
    assert len(cluster.complete_linkage(coded, ["c1", "c2"], 2, limit=3)) == 2
    traced = cluster.back_trace(coded, ["c1", "c2"], [[0.0, 0.0], [5.0, 4.4]])
    assert {(r["anchor"], r["seg_id"]) for r in traced.collect()} == {(1, 0), (2, 6)}
    assert dict(cluster.back_trace_multiplicity(coded, ["c1", "c2"], [[0.0, 0.0], [5.0, 4.4]]).collect()) == {1: 3, 2: 1}


def test_histograms(spark):
    h = ((0.8, 0.2, 0.0, 0.0), (0.6, 0.2, 0.2, 0.0), (0.6, 0.4, 0.0, 0.0))
    df = spark.createDataFrame([tuple(map(list, h))], "a array<double>, b array<double>, c array<double>")
    d = lambda x, y, **k: df.select(hist_distance(F.col(x), F.col(y), **k)).first()[0]
    for x, y in ("ab", "ac", "bc"):
        assert d(x, y, lam=0) == pytest.approx(0.08**0.5)
    for form in ("additive", "multiplicative", "mass"):
        assert d("a", "c", form=form) < min(d("a", "b", form=form), d("b", "c", form=form))


def test_fingerprints(spark):
    a = spark.createDataFrame([("e", i, x) for i, x in enumerate((1, 1, 2, 1))], "entity_id string, seg_id int, anchor int")
    t = [tuple(r)[2:] for r in profile.fingerprint_trajectory(a, 2).orderBy("seg_id").collect()]
    assert t == [(1, 0, 1), (1, 0, 2), (pytest.approx(2 / 3, abs=1e-6), pytest.approx(1 / 3, abs=1e-6), 3), (0.75, 0.25, 4)]
    last = profile.fingerprints(a, 2)
    assert tuple(last.first()) == ("e", 0.75, 0.25, 4)
    assert measures.check_mass(last, 2).first()["off"] == 0


def plain_fixpoint(points, seeds):
    """Profiles and classes by loops: distance plus the share of bins that one side alone fills, means, until nothing moves."""
    far = lambda a, b: sum((x - y) ** 2 for x, y in zip(a, b)) ** 0.5 + sum((x > 0) != (y > 0) for x, y in zip(a, b)) / len(a)
    while True:
        of = [min(range(len(seeds)), key=lambda k: (far(p, seeds[k]), k)) for p in points]
        new = [tuple(map(lambda x: sum(x) / len(x), zip(*own))) if (own := [p for p, c in zip(points, of) if c == k]) else tuple(s) for k, s in enumerate(seeds)]
        if new == [tuple(s) for s in seeds]:
            return new, of
        seeds = new


def test_class_profiles_reach_their_fixpoint(spark):
    data = [("a", 1.0, 0.0, 3), ("b", 0.9, 0.1, 3), ("c", 0.0, 1.0, 3), ("d", 0.5, 0.5, 2)]
    fps = spark.createDataFrame(data, "entity_id string, f1 double, f2 double, n long")
    profiles, sizes, members, _, converged = profile.class_profiles(fps, ProfileParams(q=2))
    assert converged and len(profiles) == 3 and sum(sizes) == 4
    of = {r["entity_id"]: r["class_id"] for r in members.collect()}
    want, classes = plain_fixpoint([r[1:3] for r in data], [(0, 1), (1, 0), (1, 1)])
    assert [of[r[0]] for r in data] == [c + 1 for c in classes] == [2, 2, 1, 3]
    assert all(p == pytest.approx(w) for p, w in zip(profiles, want, strict=True))
    assert profile.seed_rows(2) == [[0, 1], [1, 0], [1, 1]] and profile.seed_profiles(spark, 4).count() == 15
    for seeding in ("random", "kmeans++"):
        assert sum(profile.class_profiles(fps, ProfileParams(q=2, seeding=seeding))[1]) == 4


def test_scores_of_pure_profiles(spark):
    data = [(1, 1.0, 0.0, 0.0, 0.0), (2, 0.0, 1.0, 0.0, 0.0), (3, 0.0, 0.0, 1.0, 0.0), (4, 0.0, 0.0, 0.0, 1.0), (5, 0.5, 0.5, 0.0, 0.0), (6, 0.25, 0.25, 0.25, 0.25)]
    got = score.template_scores(spark.createDataFrame(data, "class_id int, p1 double, p2 double, p3 double, p4 double")).orderBy("class_id").collect()
    want = [(33.33, 33.33, 100), (33.33, 66.67, 33.33), (100, 33.33, 66.67), (100, 100, 66.67), (0, 50, 75), (0, 0, 0)]
    for r, w in zip(got, want, strict=True):
        assert (r["score_base"], r["score_range"], r["score_excur"]) == pytest.approx(w, abs=0.01)


def test_published_ranks_and_meta_classes(spark):
    pub = score.published_scores(spark)
    ranks = {(r["class_id"], r["pattern"]): r["rank"] for r in score.relative_rank(pub).collect()}
    printed = {(r[0], p): r[2 * i + 2] for r in score.PUBLISHED for i, p in enumerate(score.PATTERNS)}
    # the printed ranks merge two pairs that integer rounding keeps apart, which shifts what lies below by one each
    assert all(0 <= ranks[c] - printed[c] <= 2 for c in printed)
    of, cost = score.partition([(r[1], r[3], r[5]) for r in score.PUBLISHED], 3)
    groups = {frozenset(i + 1 for i in range(15) if of[i] == k) for k in set(of)}
    assert groups == {frozenset((4, 8, 10, 12, 14)), frozenset((2, 3, 6)), frozenset((1, 5, 7, 9, 11, 13, 15))}
    assert cost == pytest.approx(3440.6, abs=0.1)
    costs = [r["cost"] for r in score.sweep_k(pub, (1, 2, 3, 4)).collect()]
    assert costs == sorted(costs, reverse=True) and costs[1] == pytest.approx(8110.2, abs=0.1) and costs[3] == pytest.approx(2323.1, abs=0.1)


def test_agreement(spark):
    f = lambda xs: spark.createDataFrame([(str(i), str(x)) for i, x in enumerate(xs)], "entity_id string, label string")
    same = measures.agreement(f("aabb"), f("xxyy")).first()
    assert (same["rand"], same["v_measure"]) == (1, 1)
    assert measures.agreement(f("aabb"), f("xyxy")).first()["rand"] == pytest.approx(2 / 6)


def test_model_round_trip(spark, sf, tmp_path):
    from tidemark.plans.model import Profiler, ProfileModel
    from tidemark.sources import signals as s

    sig = s.user_signal(spark, sf)
    p = Profiler()
    model = p.fit(sig)
    model.save(spark, f"file://{tmp_path}/model")
    again = ProfileModel.load(spark, f"file://{tmp_path}/model")
    of = lambda m: sorted((r["entity_id"], r["class_id"]) for r in m.transform(sig).collect())
    assert of(model) == of(again) and len(of(model)) == 15
    p.register_views(sig)
    assert spark.sql("SELECT count(*) FROM class_scores").first()[0] == 15
    assert p.explain_costs(sig)["marks"] == 15
