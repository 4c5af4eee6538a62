"""Runs that share stages, rows kept in linkage, and distances to fixed histograms."""

import numpy as np
import pytest
from pyspark.sql import functions as F

from tidemark.functions import histograms
from tidemark.operators import baseline, cluster, profile
from tidemark.params import SHORT, ProfileParams
from tidemark.plans import stages


@pytest.mark.parametrize("form", ["additive", "multiplicative", "mass"])
@pytest.mark.parametrize("lam", [0.0, 1.0, 0.3])
def test_distance_to_a_fixed_histogram_is_hist_distance(spark, form, lam):
    rng = np.random.default_rng(3)
    made = rng.random((40, 4)) * (rng.random((40, 4)) > 0.3)
    df = spark.createDataFrame([tuple(map(float, r)) for r in made], "f1 double, f2 double, f3 double, f4 double")
    for row in ([0.0, 1.0, 0.0, 1.0], [0.1, 1e-10, 0.2, 0.7], [1 / 3, 1e-5, 0.0, 2 / 3]):
        wide = histograms.hist_distance(F.array("f1", "f2", "f3", "f4"), F.array(*[F.lit(v) for v in row]), lam, form)
        flat = F.expr(histograms.distance_to(["f1", "f2", "f3", "f4"], row, lam, form))
        assert df.where(wide != flat).count() == 0


@pytest.mark.parametrize("linkage", ["complete", "single"])
@pytest.mark.parametrize("metric", ["euclidean", "manhattan"])
@pytest.mark.parametrize("whole", [True, False])
def test_kept_rows_and_small_tables_give_the_same_merges(monkeypatch, linkage, metric, whole):
    rng = np.random.default_rng(5)
    points = np.unique(rng.integers(0, 6, (300, 8)).astype(float) if whole else np.round(rng.normal(size=(300, 8)), 3), axis=0)
    weights = np.ones(len(points))
    tables = cluster.dendrogram(points, weights, linkage, metric)
    asked = []
    monkeypatch.setattr(cluster._Rows, "_computed", lambda self, a, f=cluster._Rows._computed: asked.append(len(self.members[a])) or f(self, a))
    assert cluster.dendrogram(points, weights, linkage, metric, limit=10) == tables
    assert max(asked) == 1  # no merged cluster is gone through again
    monkeypatch.setattr(cluster, "KEPT", 8 * 8 * len(points))
    assert cluster.dendrogram(points, weights, linkage, metric, limit=10) == tables
    if whole:
        assert cluster._Table(points, weights, linkage, metric).d.dtype == np.uint16


def _signal(spark):
    rng = np.random.default_rng(11)
    data = [(f"e{e}", f"e{e}", i + 1, float(np.round((1 + 2 * (i > 40 + e)) * np.sin(i * (e + 3) / 7) + rng.normal() / 9, 6))) for e in range(8) for i in range(90)]
    return spark.createDataFrame(data, "entity_id string, group_id string, seq long, value double")


def test_runs_share_what_does_not_depend_on_their_parameters(spark, monkeypatch):
    sig, linked = _signal(spark), []
    monkeypatch.setattr(cluster, "complete_linkage", lambda *a, f=cluster.complete_linkage, **k: linked.append(1) or f(*a, **k))
    full = stages.profiled(sig, SHORT)
    for pp, times in ((ProfileParams(lam=0.0), 1),):
        shared, alone = stages.profiled(sig, SHORT, pp, known=full.known), stages.profiled(sig, SHORT, pp)
        assert len(linked) == times + 1, pp
        linked.pop()
        assert (shared.anchors, shared.profiles, shared.sizes, shared.rounds) == (alone.anchors, alone.profiles, alone.sizes, alone.rounds)
        assert sorted(map(tuple, shared.membership.collect())) == sorted(map(tuple, alone.membership.collect()))


def test_plus_plus_draws_read_kept_fingerprints(spark):
    seen = spark.sparkContext.accumulator(0)

    def count(batches):
        for b in batches:
            seen.add(b.num_rows)
            yield b

    made = spark.createDataFrame([(f"e{i}", i / 40, 1 - i / 40) for i in range(40)], "entity_id string, f1 double, f2 double")
    fps = made.mapInArrow(count, made.schema)
    profile.class_profiles(fps, ProfileParams(q=2, seeding="kmeans++"))
    assert seen.value == 40


@pytest.mark.parametrize("form", ["additive", "multiplicative", "mass"])
@pytest.mark.parametrize("lam", [0.0, 1.0, 0.3])
def test_distances_to_a_fixed_histogram_are_distance_to(spark, form, lam):
    rng = np.random.default_rng(4)
    made = rng.random((40, 4)) * (rng.random((40, 4)) > 0.3)
    df = spark.createDataFrame([(i, *map(float, r)) for i, r in enumerate(made)], "i int, f1 double, f2 double, f3 double, f4 double")
    for row in ([0.0, 1.0, 0.0, 1.0], [0.1, 1e-10, 0.2, 0.7], [1 / 3, 1e-5, 0.0, 2 / 3]):
        flat = df.select("i", F.expr(histograms.distance_to(["f1", "f2", "f3", "f4"], row, lam, form)).alias("d")).orderBy("i")
        assert [r["d"] for r in flat.collect()] == histograms.distances_to(made, row, lam, form).tolist()


@pytest.mark.parametrize("options", [{"seeding": "random"}, {"seeding": "kmeans++"}, {"form": "mass"}, {"form": "multiplicative", "lam": 0.3}, {"mismatch": "seed"}])
def test_rounds_of_a_small_table_take_no_job_each_and_give_the_same(spark, monkeypatch, options):
    rng, jobs = np.random.default_rng(6), []
    made = rng.multinomial(9, [0.1, 0.2, 0.3, 0.4], 300) / 9
    fps = spark.createDataFrame([(f"e{i}", *map(float, r), 9) for i, r in enumerate(made)], "entity_id string, f1 double, f2 double, f3 double, f4 double, n long")
    monkeypatch.setattr(profile, "_means", lambda m, *a, f=profile._means: jobs.extend([1] * hasattr(m, "sparkSession")) or f(m, *a))
    rest = {k: v for k, v in options.items() if k == "mismatch"}
    run = lambda: profile.class_profiles(fps, ProfileParams(**{k: v for k, v in options.items() if k not in rest}), **rest)
    small = run()
    assert not jobs
    monkeypatch.setattr(profile, "LOCAL", 100)
    large = run()
    assert len(jobs) == large[3] > 1
    assert np.allclose(small[0], large[0], rtol=0, atol=1e-12) and small[1] == large[1] and small[3:] == large[3:]
    assert sorted(map(tuple, small[2].collect())) == sorted(map(tuple, large[2].collect()))


def _once(monkeypatch):
    """Counts segmentations."""
    made = []
    for m in (stages, baseline):
        monkeypatch.setattr(m, "segment", lambda *a, f=m.segment: made.append(1) or f(*a))
    return made


def test_halves_take_segments_from_the_full_run(spark, monkeypatch):
    sig, made = _signal(spark), _once(monkeypatch)
    got = {r["variant"]: r for r in baseline.stability(sig).collect()}
    assert len(made) == 1
    full = stages.profiled(sig, SHORT)
    label = lambda run: run.membership.select("entity_id", F.col("class_id").cast("string").alias("label"))
    for k in (0, 1):
        alone = stages.profiled(sig.where(F.pmod(F.xxhash64("entity_id"), F.lit(2)) == k), SHORT)
        same = baseline.agreement(label(full), label(alone)).first()
        row = got[f"half_{k}"]
        assert (row["entities"], row["rand"], row["v_measure"]) == (same["entities"], same["rand"], same["v_measure"])
        assert (row["anchors"], row["classes"]) == (len(alone.anchors), sum(n > 0 for n in alone.sizes))


def test_axes_are_segmented_at_once_and_profiled_alone(spark, monkeypatch):
    # entities of one name on two axes, and names with the sign that parts them from the axis
    both = _signal(spark).withColumn("entity_id", F.concat(F.lit("1@"), "entity_id"))
    sig3 = both.withColumn("group_id", F.lit("x@y")).unionByName(both.withColumn("group_id", F.lit("x")).withColumn("value", F.round(F.col("value") * F.cos("seq"), 6)))
    made = _once(monkeypatch)
    got = baseline.profile_axes(sig3)
    assert len(made) == 1 and list(got) == ["x", "x@y"]
    for a, run in got.items():
        alone = stages.profiled(sig3.where(F.col("group_id") == a), SHORT)
        assert (run.anchors, run.sizes, run.rounds) == (alone.anchors, alone.sizes, alone.rounds)
        for frame in ("segments", "fingerprints", "membership"):
            assert sorted(map(tuple, getattr(run, frame).collect())) == sorted(map(tuple, getattr(alone, frame).collect()))
