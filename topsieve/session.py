"""Sessions, staged tables, and how the package's code reaches the executors."""

from __future__ import annotations

import tempfile
import uuid
import zipfile
from contextlib import contextmanager
from pathlib import Path

from pyspark.sql import DataFrame, SparkSession


def ship(spark: SparkSession) -> SparkSession:
    """Sends this package to the executors, once for a Spark context, so that their Python workers can import it wherever they run."""
    sc, here = spark.sparkContext, Path(__file__).resolve().parent
    if getattr(sc, "_topsieve_shipped", False) or not here.is_dir():
        return spark
    target = Path(tempfile.mkdtemp(prefix="topsieve-code-")) / "topsieve_code.zip"
    with zipfile.ZipFile(target, "w", zipfile.ZIP_DEFLATED) as z:
        for p in sorted(here.rglob("*.py")):
            z.write(p, f"topsieve/{p.relative_to(here)}")
    sc.addPyFile(str(target))
    sc._topsieve_shipped = True
    return spark


def local_session(cores: str = "*", partitions: int = 8) -> SparkSession:
    """A session for tests and trials on one machine."""
    builder = SparkSession.builder.master(f"local[{cores}]").config("spark.sql.shuffle.partitions", str(partitions)).config("spark.ui.enabled", "false")
    return builder.config("spark.sql.session.timeZone", "UTC").config("spark.ui.showConsoleProgress", "false").config("spark.driver.memory", "8g").getOrCreate()


def shared_folder(spark: SparkSession) -> str:
    """The folder that all executors share (spark.checkpoint.dir). Only where none is set and all tasks run on this machine (local[...]), as in tests, a local one is made; a cluster must name one."""
    sc = spark.sparkContext
    found = spark.conf.get("spark.checkpoint.dir", None) or sc.getCheckpointDir()
    if not found:
        if not sc.master.startswith("local[") and sc.master != "local":
            raise RuntimeError("set spark.checkpoint.dir to a folder that the driver and all executors share")
        sc.setCheckpointDir(tempfile.mkdtemp(prefix="topsieve-"))
        found = sc.getCheckpointDir()
    return found.rstrip("/")


def fresh(columns: list[str], name: str) -> str:
    """A column name that none of `columns` has, whatever its case."""
    taken, out = {c.lower() for c in columns}, f"__{name}"
    while out.lower() in taken:
        out += "_"
    return out


_OPEN: list[list[str]] = []  # paths made inside each staging(), innermost last


def staging_path(spark: SparkSession, name: str) -> str:
    path = f"{shared_folder(spark)}/topsieve-{name}-{uuid.uuid4().hex}"
    for made in _OPEN:
        made.append(path)
    return path


def delete(spark: SparkSession, path: str) -> None:
    target = spark._jvm.org.apache.hadoop.fs.Path(path)
    target.getFileSystem(spark._jsc.hadoopConfiguration()).delete(target, True)


def discard(stored: DataFrame) -> None:
    """Deletes a table that materialise() gave, when nothing that is still to run reads it."""
    files = stored.inputFiles()
    if files and "/topsieve-" in files[0]:
        delete(stored.sparkSession, files[0].rsplit("/", 1)[0])


@contextmanager
def staging(spark: SparkSession):
    """Deletes, at its end, all tables that were staged inside: results must have been written or collected by then."""
    made: list[str] = []
    _OPEN.append(made)
    try:
        yield
    finally:
        _OPEN.remove(made)
        for path in made:
            delete(spark, path)


#: Spark's switch for deleting a query's shuffle files at its end; else they stay until the driver happens to collect its garbage.
_FREE = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"


@contextmanager
def _freeing(spark: SparkSession):
    before = spark.conf.get(_FREE, None)
    spark.conf.set(_FREE, "true")
    try:
        yield
    finally:
        spark.conf.unset(_FREE) if before is None else spark.conf.set(_FREE, before)


def materialise(df: DataFrame, name: str) -> DataFrame:
    """Writes df as a Parquet table into the shared folder and reads it back: cuts the lineage, survives lost executors. The table stays until a staging() around it ends or drop_tables(); the
    shuffle files behind it, which nothing reads again, go at once."""
    path = staging_path(df.sparkSession, name)
    with _freeing(df.sparkSession):
        df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def drop_tables(spark: SparkSession, name: str = "*") -> None:
    """Deletes the tables that materialise() wrote under this name (all by default), once their readers are done."""
    root = spark._jvm.org.apache.hadoop.fs.Path(shared_folder(spark))
    fs = root.getFileSystem(spark._jsc.hadoopConfiguration())
    for status in fs.globStatus(spark._jvm.org.apache.hadoop.fs.Path(root, f"topsieve-{name}-*")) or []:
        fs.delete(status.getPath(), True)
