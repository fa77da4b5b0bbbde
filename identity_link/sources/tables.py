"""Readers, stage tables and the model store. Schemas are declared, not inferred."""

from __future__ import annotations

import json
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import types as T

ACCOUNTS = T.StructType([
    T.StructField("account_id", T.LongType()),
    T.StructField("handle", T.StringType()),
    T.StructField("display_name", T.StringType()),
    T.StructField("following", T.ArrayType(T.StringType())),
    T.StructField("verified", T.BooleanType()),
    T.StructField("_corrupt_record", T.StringType()),
])
EDGES = T.StructType([T.StructField("src", T.LongType()), T.StructField("dst", T.LongType()), T.StructField("weight", T.LongType())])


def shared_folder(spark: SparkSession) -> str:
    """The shared folder for checkpoints: the session's own; in a local session without one, a temporary one."""
    sc = spark.sparkContext
    if not sc._jsc.sc().getCheckpointDir().isDefined():
        folder = spark.conf.get("spark.checkpoint.dir", None)
        if not folder:
            if sc.master.startswith("local-cluster") or not sc.master.startswith("local"):
                raise RuntimeError("set spark.checkpoint.dir to a folder that all executors share")
            folder = tempfile.mkdtemp(prefix="checkpoints-")
        sc.setCheckpointDir(folder)
    return sc._jsc.sc().getCheckpointDir().get()


def stored(df: DataFrame) -> DataFrame:
    """The rows, written once to the shared folder. Columns are packed there, so large stages take a fraction of a checkpoint's space."""
    path = f"{shared_folder(df.sparkSession)}/stage-{uuid.uuid4().hex}"
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def load_table(spark: SparkSession, sf_dir: str, name: str, columns: list[str] | None = None) -> DataFrame:
    df = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    return df.select(*columns) if columns else df


def read_accounts(spark: SparkSession, path: str, fmt: str = "json") -> DataFrame:
    """Crawled accounts; lines that don't fit are kept in ``_corrupt_record``. In CSV the followed IDs are blank-separated."""
    options = {"mode": "PERMISSIVE", "columnNameOfCorruptRecord": "_corrupt_record"}
    if fmt == "json":
        return spark.read.schema(ACCOUNTS).options(**options).json(path)
    if fmt != "csv":
        raise ValueError(fmt)
    from pyspark.sql import functions as F

    flat = T.StructType([T.StructField(f.name, T.StringType() if f.name == "following" else f.dataType) for f in ACCOUNTS])
    return spark.read.schema(flat).options(header=True, **options).csv(path).withColumn("following", F.split("following", " "))


def read_edges(spark: SparkSession, path: str, sep: str = "\t") -> DataFrame:
    """An edge list: source, target and (optional) weight."""
    return spark.read.schema(EDGES).option("sep", sep).option("mode", "DROPMALFORMED").csv(path)


def write_stage(df: DataFrame, name: str, bucket_by: str, n: int = 8) -> DataFrame:
    """A stage table bucketed and sorted by a key, so later joins on it need no exchange on this side."""
    df.write.mode("overwrite").bucketBy(n, bucket_by).sortBy(bucket_by).saveAsTable(name)
    return df.sparkSession.table(name)


def save_model(spark: SparkSession, path: str, kind: str, weights: dict[str, float], **options: float) -> None:
    """One row for each weight, with the options of the fit as JSON."""
    rows = [(kind, k, float(v), json.dumps(options, sort_keys=True)) for k, v in weights.items()]
    spark.createDataFrame(rows, "kind string, feature string, weight double, options string").coalesce(1).write.mode("overwrite").parquet(path)


def load_model(spark: SparkSession, path: str) -> tuple[str, dict[str, float], dict[str, float]]:
    rows = spark.read.parquet(path).collect()
    return rows[0]["kind"], {r["feature"]: r["weight"] for r in rows}, json.loads(rows[0]["options"])
