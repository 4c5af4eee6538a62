"""Estimator and model: fit a signal once, then profile others against the same anchors and classes."""

from __future__ import annotations

import json
from dataclasses import asdict

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from tidemark.operators import discretize, features, profile, score
from tidemark.operators.segment import funnel, segment
from tidemark.params import SHORT, ProfileParams, SegmentParams
from tidemark.plans import stages
from tidemark.sources.files import signal_views


class ProfileModel:
    """Cut points, anchors and class profiles of a fitted signal."""

    def __init__(self, sp: SegmentParams, pp: ProfileParams, cutoffs: list[tuple], anchors: list, profiles: list, sizes: list):
        self.sp, self.pp, self.cutoffs, self.anchors, self.profiles, self.sizes = sp, pp, cutoffs, anchors, profiles, sizes

    def cutoff_frame(self, spark: SparkSession) -> DataFrame:
        return spark.createDataFrame(self.cutoffs, "feature string, lo double, q1 double, q2 double, q3 double, hi double, version int")

    def transform(self, sig: DataFrame) -> DataFrame:
        """(entity_id, f1..fq, n, class_id, dist) of any signal."""
        q = len(self.anchors)
        _, moments = stages.described(sig, segment(sig, self.sp))
        codes = discretize.discretize(moments, self.cutoff_frame(sig.sparkSession), features.MOMENTS, self.pp.bins)
        fps = profile.fingerprints(profile.assign_anchors(codes, self.anchors, stages.MOMENT_CODES), q)
        return profile.assign_class(fps, self.profiles, q, self.pp.lam, self.pp.form)

    def scores(self, spark: SparkSession) -> DataFrame:
        return score.template_scores(profile.profiles_frame(spark, self.profiles, self.sizes))

    def save(self, spark: SparkSession, path: str) -> None:
        """One JSON row, written by Spark so that any of its stores will do."""
        text = json.dumps({"segment": asdict(self.sp), "profile": asdict(self.pp), "cutoffs": self.cutoffs, "anchors": self.anchors, "profiles": self.profiles, "sizes": self.sizes})
        spark.createDataFrame([(text,)], "value string").coalesce(1).write.mode("overwrite").text(path)

    @staticmethod
    def load(spark: SparkSession, path: str) -> ProfileModel:
        m = json.loads(spark.read.text(path).first()[0])
        m["segment"]["checkpoints"] = tuple(m["segment"]["checkpoints"])
        return ProfileModel(SegmentParams(**m["segment"]), ProfileParams(**m["profile"]), [tuple(c) for c in m["cutoffs"]], m["anchors"], m["profiles"], m["sizes"])


class Profiler:
    """Profiler(segment parameters, profile parameters).fit(signal)"""

    def __init__(self, sp: SegmentParams = SHORT, pp: ProfileParams = ProfileParams()):
        if not pp.discretize:
            raise ValueError("a model keeps cut points; without them use plans.stages.profiled")
        self.sp, self.pp, self.run = sp, pp, None

    def fit(self, sig: DataFrame) -> ProfileModel:
        self.run = run = stages.profiled(sig, self.sp, self.pp)
        cuts = [tuple(r) for r in discretize.fit_cutoffs(run.moments, features.MOMENTS).collect()]  # five rows
        run.release()
        return ProfileModel(self.sp, self.pp, cuts, run.anchors, run.profiles, run.sizes)

    def register_views(self, sig: DataFrame) -> None:
        signal_views(sig, self.run)

    def explain_costs(self, sig: DataFrame) -> dict:
        """Counters of a fitted run: samples judged, survivors of each check, different codes, classes in use, rounds."""
        row = funnel(sig, self.sp).first().asDict()
        codes = self.run.shape_codes.select(*stages.SHAPE_CODES).distinct().agg(F.count("*")).first()[0]
        return row | {"codes": codes, "classes": sum(n > 0 for n in self.run.sizes), "rounds": self.run.rounds, "converged": self.run.converged}
