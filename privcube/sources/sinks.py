"""Shared scratch tables, and sinks for releases."""

from __future__ import annotations

import json
import tempfile
import uuid

from py4j.protocol import Py4JJavaError
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def shared_dir(spark: SparkSession) -> str:
    """spark.checkpoint.dir as the session has it; a local temporary folder only where it is unset and
    all of Spark is one process. A cluster without the setting is an error."""
    sc = spark.sparkContext
    at = sc.getConf().get("spark.checkpoint.dir") or spark.conf.get("spark.checkpoint.dir", None)
    if not sc.getCheckpointDir():
        if not at and sc.master != "local" and not sc.master.startswith("local["):
            raise RuntimeError("spark.checkpoint.dir must name a folder that the executors share")
        sc.setCheckpointDir(at or tempfile.mkdtemp(prefix="privcube-"))
    return (at or sc.getCheckpointDir()).rstrip("/")


def scratch(spark: SparkSession, what: str) -> str:
    return f"{shared_dir(spark)}/{what}-{uuid.uuid4().hex}"


class Files:
    """Files and folders of a path's own file system, through Spark's."""

    def __init__(self, spark: SparkSession, path: str):
        sc, fs = spark.sparkContext, spark.sparkContext._jvm.org.apache.hadoop.fs
        self._at = fs.Path
        self._fs = self._at(path).getFileSystem(sc._jsc.hadoopConfiguration())
        self._moves = fs.FileContext.getFileContext(self._fs.getUri(), sc._jsc.hadoopConfiguration())
        self._once = sc._gateway.new_array(fs.Options.Rename, 0)

    def exists(self, path: str) -> bool:
        return self._fs.exists(self._at(path))

    def names(self, path: str) -> list[str]:
        return sorted(s.getPath().getName() for s in self._fs.listStatus(self._at(path))) if self.exists(path) else []

    def make(self, path: str) -> None:
        self._fs.mkdirs(self._at(path))

    def remove(self, path: str) -> None:
        self._fs.delete(self._at(path), True)

    def put(self, path: str, row) -> None:
        out = self._fs.create(self._at(path), True)
        out.write(json.dumps(row).encode())
        out.close()

    def get(self, path: str):
        at = self._fs.open(self._at(path))
        try:
            return json.loads(bytes(at.readAllBytes()))
        finally:
            at.close()

    def move_once(self, path: str, to: str) -> bool:
        """Rename, in one step, if there is nothing at `to`; else drop what was to be moved. Of several
        writers one succeeds."""
        try:
            self._moves.rename(self._at(path), self._at(to), self._once)
            return True
        except Py4JJavaError as e:
            if "FileAlreadyExists" not in str(e.java_exception):
                raise
            self.remove(path)
            return False


def frozen(df: DataFrame, what: str) -> DataFrame:
    """df as a table in the shared folder, written once: noise is drawn before anything reads it."""
    path = scratch(df.sparkSession, what)
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def write_release(cells: DataFrame, path: str, format: str = "parquet") -> None:
    """A folder per cuboid. Ranges of cells go to tasks, so the finest cuboid, with most of all cells,
    is written by many, and a slice reads few files and row groups."""
    out = cells.repartitionByRange("cuboid", "cell").sortWithinPartitions("cuboid", "cell")
    out.write.format(format).partitionBy("cuboid").mode("overwrite").option("partitionOverwriteMode", "dynamic").save(path)


def read_release(spark: SparkSession, path: str, schema: str = "cuboid int, cell long, value double", format: str = "parquet") -> DataFrame:
    return spark.read.schema(schema).format(format).load(path)


def manifest_row(spark: SparkSession, manifest: dict) -> DataFrame:
    """release, epsilon, n_sources, json of a manifest."""
    return spark.createDataFrame([(manifest["release"], float(manifest["epsilon"]), len(manifest["scales"]), json.dumps(manifest, sort_keys=True))], "release string, epsilon double, n_sources int, json string")


def round_trip(df: DataFrame, format: str) -> DataFrame:
    """df written in a format to the shared folder and read again with its schema."""
    path = scratch(df.sparkSession, f"round-{format}")
    writer = df.write.format(format)
    (writer.option("header", True) if format == "csv" else writer).save(path)
    reader = df.sparkSession.read.schema(df.schema).format(format)
    return (reader.option("header", True) if format == "csv" else reader).load(path).select(*map(F.col, df.columns))
