"""Files and tables: signals and profiles written and read with stated schemas."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

FORMATS = ("parquet", "csv", "json", "orc")


def save(df: DataFrame, path: str, fmt: str = "parquet", partition_by: list[str] | None = None) -> None:
    if fmt not in FORMATS:
        raise ValueError(f"format is one of {FORMATS}")
    w = df.write.mode("overwrite").format(fmt)
    w = w.option("header", True).option("timestampNTZFormat", "yyyy-MM-dd'T'HH:mm:ss.SSSSSS") if fmt in ("csv", "json") else w
    (w.partitionBy(*partition_by) if partition_by else w).save(path)


def load(spark: SparkSession, path: str, fmt: str, schema: T.StructType) -> DataFrame:
    """No inference: the schema is stated."""
    r = spark.read.format(fmt).schema(schema)
    r = r.option("header", True).option("timestampNTZFormat", "yyyy-MM-dd'T'HH:mm:ss.SSSSSS") if fmt in ("csv", "json") else r
    return r.load(path)


def save_signal(sig: DataFrame, table: str, buckets: int = 16) -> None:
    """A table bucketed and sorted by entity, so that later stages need no exchange for windows over entities."""
    sig.write.mode("overwrite").bucketBy(buckets, "entity_id").sortBy("entity_id", "seq").format("parquet").saveAsTable(table)


def versions(spark: SparkSession, path: str) -> list[int]:
    """Whole versions under a path, in order; one that a lost job left half written isn't among them."""
    folder = spark._jvm.org.apache.hadoop.fs.Path(path)
    fs = folder.getFileSystem(spark._jsc.hadoopConfiguration())
    found = [s.getPath() for s in fs.listStatus(folder)] if fs.exists(folder) else []
    done = [p.getName() for p in found if fs.exists(spark._jvm.org.apache.hadoop.fs.Path(p, "_SUCCESS"))]
    return sorted(int(n.removeprefix("version=")) for n in done if n.startswith("version="))


def write_profiles(df: DataFrame, path: str, keys: list[str], version: int, prior: int | None = None) -> None:
    """Upsert by key as a new version folder: the rows of the prior version (one less unless told, 0: none) without new ones for their key, and the new ones."""
    spark = df.sparkSession
    prior = version - 1 if prior is None else prior
    if prior > 0:
        old = spark.read.parquet(f"{path}/version={prior}")
        df = old.join(df.select(*keys), keys, "left_anti").unionByName(df)
    df.write.mode("overwrite").parquet(f"{path}/version={version}")


def read_profiles(spark: SparkSession, path: str, version: int) -> DataFrame:
    return spark.read.parquet(f"{path}/version={version}")


def planted_udtf(spark: SparkSession) -> None:
    """planted(entity, n, change, factor, spike, height) as a SQL table function."""
    from pyspark.sql.functions import udtf

    @udtf(returnType="entity_id string, seq bigint, value double")
    class Planted:
        def eval(self, entity: str, n: int, change: int, factor: float, spike: int, height: float):
            from math import sin

            for r in range(1, n + 1):
                yield entity, r, round((factor if r >= change else 1.0) * sin(6.283185307179586 * r / 8) + (height if r == spike else 0.0), 6)

    spark.udtf.register("planted", Planted)


def segments_udtf(spark: SparkSession) -> None:
    """segments_of(last, marks) as a SQL table function for lateral joins: the segments between an entity's marks."""
    from pyspark.sql.functions import udtf

    @udtf(returnType="seg_id int, start_seq bigint, end_seq bigint")
    class SegmentsOf:
        def eval(self, last: int, marks: list):
            starts = sorted({1, *(marks or [])})
            for i, (a, b) in enumerate(zip(starts, [*starts[1:], last + 1], strict=True)):
                yield i, a, b - 1

    spark.udtf.register("segments_of", SegmentsOf)


def planted_source(spark: SparkSession) -> None:
    """format("planted"): planted waves as a data source; options entities, samples, change, factor. One partition per 64 entities."""
    from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

    class Block(InputPartition):
        def __init__(self, first: int, last: int):
            self.first, self.last = first, last

    class Reader(DataSourceReader):
        def __init__(self, options):
            self.n, self.m = int(options.get("entities", "4")), int(options.get("samples", "80"))
            self.change, self.factor = int(options.get("change", "40")), float(options.get("factor", "3"))

        def partitions(self):
            return [Block(i, min(i + 64, self.n)) for i in range(0, self.n, 64)]

        def read(self, part):
            from math import sin

            for e in range(part.first, part.last):
                for r in range(1, self.m + 1):
                    yield str(e), r, round((self.factor if r >= self.change else 1.0) * sin(6.283185307179586 * r / 8 + e), 6)

    class Planted(DataSource):
        @classmethod
        def name(cls):
            return "planted"

        def schema(self):
            return "entity_id string, seq bigint, value double"

        def reader(self, schema):
            return Reader(self.options)

    spark.dataSource.register(Planted)


def signal_views(sig: DataFrame, run) -> None:
    """Temporary views over a run (as plans.stages.profiled() gives it): signal, segments, fingerprints, class_profiles, class_scores."""
    from tidemark.operators.profile import profiles_frame

    sig.createOrReplaceTempView("signal")
    run.segments.createOrReplaceTempView("segments")
    run.fingerprints.createOrReplaceTempView("fingerprints")
    profiles_frame(sig.sparkSession, run.profiles, run.sizes).createOrReplaceTempView("class_profiles")
    if run.scores is not None:
        run.scores.select("class_id", F.col("score_base"), F.col("score_range"), F.col("score_excur")).createOrReplaceTempView("class_scores")
