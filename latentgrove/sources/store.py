"""Reading tables, and intermediate tables in the folder that all executors share."""

from __future__ import annotations

import atexit
import shutil
import tempfile
import uuid
from dataclasses import fields

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def load(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def spread(df: DataFrame) -> DataFrame:
    """A scan of fewer splits than cores, dealt out before heavy work on its rows; any larger table stays as it is."""
    cores = df.sparkSession.sparkContext.defaultParallelism
    return df.repartition(cores) if df.rdd.getNumPartitions() < cores else df


_OWN: dict[str, str] = {}


def shared_folder(spark: SparkSession) -> str:
    """The folder that driver and executors share: spark.checkpoint.dir. Where it is unset, a temporary one that goes with the process, in local mode only."""
    if folder := spark.conf.get("spark.checkpoint.dir", None):
        return folder.rstrip("/")
    sc = spark.sparkContext
    if sc.master.split("[")[0] != "local":
        raise RuntimeError("spark.checkpoint.dir must name a folder that all executors share")
    if sc.applicationId not in _OWN:
        _OWN[sc.applicationId] = tempfile.mkdtemp(prefix="shared-")
        atexit.register(shutil.rmtree, _OWN[sc.applicationId], ignore_errors=True)
    return _OWN[sc.applicationId]


def ready(spark: SparkSession) -> None:
    """Let checkpoint() work in the shared folder."""
    sc = spark.sparkContext
    if sc._jsc.sc().getCheckpointDir().isEmpty():
        sc.setCheckpointDir(shared_folder(spark))


#: Rows that are worth a task of their own.
FEW = 2048


def keep(df: DataFrame, rows: int = 200_000) -> DataFrame:
    """The same rows, computed once and read from the shared folder afterwards; survives a lost executor.

    Partitions are merged to about ``rows`` rows each, so that small tables do not carry on as many tiny tasks; tables of
    more than FEW rows a core still occupy every core.
    """
    ready(df.sparkSession)
    out = df.checkpoint(eager=True)
    if out.rdd.getNumPartitions() == 1:
        return out
    n = out.count()
    return out.coalesce(max(1, -(-n // rows), min(df.sparkSession.sparkContext.defaultParallelism, n // FEW)))


def table(df: DataFrame) -> DataFrame:
    """The same rows, written once as Parquet in the shared folder: of known size to the planner, packed into full splits. ``discard`` deletes it."""
    spark = df.sparkSession
    path = f"{shared_folder(spark)}/table-{uuid.uuid4().hex}"
    df.write.parquet(path)
    out = spark.read.schema(df.schema).parquet(path)
    out._kept_at = path
    return out


def discard(*tables: DataFrame | None) -> None:
    """Delete tables made by ``table`` that no plan reads any more; others are left alone."""
    for t in tables:
        if path := t is not None and t.__dict__.get("_kept_at"):
            spark = t.sparkSession
            at = spark._jvm.org.apache.hadoop.fs.Path(path)
            at.getFileSystem(spark._jsparkSession.sessionState().newHadoopConf()).delete(at, True)


def save_forest(forest, path: str) -> None:
    """trees, nodes and members as Parquet; members by tree, so that a probe reads only the trees it asks."""
    forest.trees.write.mode("overwrite").parquet(f"{path}/trees")
    forest.nodes.write.mode("overwrite").partitionBy("tree_id").parquet(f"{path}/nodes")
    forest.members.repartition("tree_id", "leaf_id").sortWithinPartitions("tree_id", "leaf_id").write.mode("overwrite").partitionBy("tree_id").parquet(f"{path}/members")
    settings = {f.name: getattr(forest, f.name) for f in fields(forest) if f.name not in ("trees", "nodes", "members")}
    forest.trees.sparkSession.createDataFrame([settings], schema=", ".join(f"{k} {'string' if isinstance(v, str) else 'bigint'}" for k, v in settings.items())).write.mode("overwrite").parquet(f"{path}/settings")


def load_forest(spark: SparkSession, path: str):
    from ..operators.forest import Forest

    part = lambda name: spark.read.parquet(f"{path}/{name}").withColumn("tree_id", F.col("tree_id").cast("int"))
    settings = spark.read.parquet(f"{path}/settings").first().asDict()
    return Forest(trees=part("trees"), nodes=part("nodes").select(*Forest.NODE_COLUMNS), members=part("members").select(*Forest.MEMBER_COLUMNS), **settings)


def save_bucketed(members: DataFrame, table: str, buckets: int = 64) -> None:
    """Leaf members as a bucketed table: probes joined on (tree_id, leaf_id) need no shuffle of it."""
    members.write.mode("overwrite").bucketBy(buckets, "tree_id", "leaf_id").sortBy("tree_id", "leaf_id").saveAsTable(table)
