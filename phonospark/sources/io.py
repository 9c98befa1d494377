"""Round trips through file formats, bucketed tables, and the inventory as a Python data source."""

from __future__ import annotations

import gc
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql.datasource import DataSource, DataSourceReader

from ..functions import latin as la


def shared_root(spark: SparkSession) -> str:
    """The shared folder of the session (spark.checkpoint.dir); a temporary one only on one machine, as in tests."""
    root = spark.sparkContext.getConf().get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if root:
        return root.rstrip("/")
    if not spark.sparkContext.master.startswith("local"):
        raise ValueError("set spark.checkpoint.dir to a folder that driver and executors share")
    if _LOCAL.get("app") != spark.sparkContext.applicationId:
        _LOCAL.update(app=spark.sparkContext.applicationId, path=tempfile.mkdtemp(prefix="tables-"))
    return _LOCAL["path"]


_LOCAL: dict[str, str] = {}
_STORED: dict[tuple, str] = {}


def fresh(spark: SparkSession, name: str) -> str:
    """A new path in the shared folder of the session."""
    return f"{shared_root(spark)}/{name}-{uuid.uuid4().hex}"


def let_go(spark: SparkSession) -> None:
    """Asks for the shuffle files of finished writes to be deleted now; else they stay until the driver happens to collect garbage."""
    gc.collect()
    spark.sparkContext._jvm.System.gc()


def saved(spark: SparkSession, df: DataFrame, name: str) -> DataFrame:
    """Written to the shared folder and read again: what follows is computed from the table."""
    path = fresh(spark, name)
    df.write.parquet(path)
    let_go(spark)
    return spark.read.schema(df.schema).parquet(path)


def stored(spark: SparkSession, source: str, name: str, build) -> DataFrame:
    """A model table that is built once for a session and an input folder; it is built again where it is gone."""
    key = (spark.sparkContext.applicationId, source, name)
    path = _STORED.get(key)
    if path is not None:
        where = spark._jvm.org.apache.hadoop.fs.Path(f"{path}/_SUCCESS")
        if where.getFileSystem(spark._jsc.hadoopConfiguration()).exists(where):
            return spark.read.parquet(path)
    path = fresh(spark, name)
    build().write.parquet(path)
    let_go(spark)
    _STORED[key] = path
    return spark.read.parquet(path)


def roundtrip(spark: SparkSession, df: DataFrame, kind: str, **options) -> DataFrame:
    """Writes and reads again with the schema it had."""
    path = fresh(spark, kind)
    df.write.format(kind).options(**options).save(path)
    return spark.read.format(kind).schema(df.schema).options(**options).load(path)


def bucketed(spark: SparkSession, df: DataFrame, name: str, key: str, buckets: int) -> str:
    """Saves a table bucketed by its key, dealt by that key first so that each bucket is one file."""
    table = f"{name}_{uuid.uuid4().hex[:12]}"
    df.repartition(buckets, key).write.bucketBy(buckets, key).sortBy(key).saveAsTable(table)
    return table


class InventorySource(DataSource):
    """format("inventory").option("name", "latin"): letter, class."""

    @classmethod
    def name(cls) -> str:
        return "inventory"

    def schema(self) -> str:
        return "letter string, cls string"

    def reader(self, schema) -> DataSourceReader:
        return InventoryReader(self.options.get("name", "latin"))


class InventoryReader(DataSourceReader):
    def __init__(self, name: str):
        if name != "latin":
            raise ValueError(f"no inventory {name}")

    def read(self, partition):
        for c in la.VOWELS:
            yield c, "V"
        for c in la.CONSONANTS:
            yield c, "C"


def register(spark: SparkSession) -> None:
    spark.dataSource.register(InventorySource)
