"""Index tables on disk and vector import."""

from __future__ import annotations

import json
from dataclasses import asdict

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.generators import generator
from ..functions.workload import QueryStats
from ..operators.rtree import RTree
from ..operators.vafile import VAFile
from ..storage import stored
from .fixtures import positions


def read_vectors(spark: SparkSession, path: str, kind: str = "parquet", id_col: str = "id", columns: list[str] | None = None, vec_col: str = "vec") -> DataFrame:
    """(id, vec) from Parquet, CSV or JSON: one array column, or a list of number columns."""
    if kind == "csv":
        if not columns:
            raise ValueError("CSV holds no arrays: name the coordinate columns")
        raw = spark.read.csv(path, header=True, schema=f"{id_col} bigint, " + ", ".join(f"{c} double" for c in columns))
    elif kind == "json":
        raw = spark.read.json(path)
    elif kind == "parquet":
        raw = spark.read.parquet(path)
    else:
        raise ValueError("kind must be parquet, csv or json")
    vec = F.array(*[F.col(c).cast("double") for c in columns]) if columns else F.transform(vec_col, lambda x: x.cast("double"))
    return raw.select(F.col(id_col).cast("bigint").alias("id"), vec.alias("vec"))


def write_rtree(tree: RTree, path: str, leaves_a_bucket: int = 256) -> None:
    """Points clustered by leaf in directories of ``leaves_a_bucket`` neighbouring leaves, boxes
    (which name their bucket) and metadata beside them: a search reads the directories of the
    leaves that it chooses."""
    order = positions(tree.leaves.drop("bucket"), ["path", "leaf_id"])
    leaves = stored(order.withColumn("bucket", F.floor(F.col("pos") / leaves_a_bucket).cast("long")).drop("pos"), "buckets")
    points = tree.points.select("id", "vec", "f", "leaf_id", "path").join(leaves.select("leaf_id", "bucket"), "leaf_id")
    points.repartitionByRange("bucket", "leaf_id").sortWithinPartitions("bucket", "leaf_id").write.partitionBy("bucket").parquet(f"{path}/points")
    leaves.write.parquet(f"{path}/leaves")
    stats = tree.options["stats"]
    meta = {"kind": "rtree", "gen": tree.gen.key, "d": tree.d, "page_bytes": tree.page_bytes, **tree.options, "stats": asdict(stats) if stats else None}
    _write_meta(tree.points.sparkSession, meta, path)


def _write_meta(spark: SparkSession, meta: dict, path: str) -> None:
    spark.createDataFrame([(json.dumps(meta),)], "meta string").coalesce(1).write.text(f"{path}/meta")


def read_rtree(spark: SparkSession, path: str) -> RTree:
    meta = json.loads(spark.read.text(f"{path}/meta").first()[0])
    kind, gen, d, page_bytes = (meta.pop(k) for k in ("kind", "gen", "d", "page_bytes"))
    if kind != "rtree":
        raise ValueError(f"{path} holds an index of kind {kind}")
    stats = meta["stats"]
    meta["stats"] = QueryStats(tuple(stats["pos"]), tuple(stats["neg"]), stats["n"]) if stats else None
    points = spark.read.parquet(f"{path}/points").withColumn("bucket", F.col("bucket").cast("long"))
    return RTree(points, spark.read.parquet(f"{path}/leaves"), generator(gen), d, page_bytes, meta)


def write_va(va: VAFile, path: str) -> None:
    """Codes apart from points, so that the first pass reads narrow rows only."""
    va.points.write.parquet(f"{path}/points")
    va.codes.write.parquet(f"{path}/codes")
    _write_meta(va.points.sparkSession, {"kind": "va", "gen": va.gen.key, "d": va.d, "ranges": va.ranges, "bits": va.bits, "n": va.n}, path)


def read_va(spark: SparkSession, path: str) -> VAFile:
    meta = json.loads(spark.read.text(f"{path}/meta").first()[0])
    if meta["kind"] != "va":
        raise ValueError(f"{path} holds an index of kind {meta['kind']}")
    return VAFile(spark.read.parquet(f"{path}/points"), spark.read.parquet(f"{path}/codes"), [tuple(r) for r in meta["ranges"]], meta["bits"], generator(meta["gen"]), meta["d"], meta["n"])


def read_index(spark: SparkSession, path: str) -> RTree | VAFile:
    """Whatever index a folder holds."""
    kind = json.loads(spark.read.text(f"{path}/meta").first()[0])["kind"]
    return {"rtree": read_rtree, "va": read_va}[kind](spark, path)


def write_bucketed(points: DataFrame, table: str, buckets: int) -> None:
    """A table of points bucketed and sorted by id: joins of candidates with points on the id
    then shuffle the candidates only."""
    points.write.mode("overwrite").bucketBy(buckets, "id").sortBy("id").format("parquet").saveAsTable(table)
