"""Making a session that someone else started able to run the package."""

from __future__ import annotations

import os
import tempfile
import uuid
import zipfile
from collections.abc import Iterator
from contextlib import contextmanager

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql.pandas.types import to_arrow_schema
from pyspark.sql.types import StructType

_SHIPPED: set[str] = set()


def ship(spark: SparkSession) -> None:
    """Sends the package to the executors' Python workers, once for each application."""
    app = spark.sparkContext.applicationId
    if app in _SHIPPED:
        return
    root = os.path.dirname(os.path.dirname(os.path.dirname(os.path.abspath(__file__))))
    folder = tempfile.mkdtemp(prefix="ranklens-")
    path = os.path.join(folder, "ranklens_code.zip")
    with zipfile.ZipFile(path, "w") as out:
        for here, _, names in os.walk(os.path.join(root, "ranklens")):
            for name in names:
                if name.endswith(".py"):
                    full = os.path.join(here, name)
                    out.write(full, os.path.relpath(full, root))
    spark.sparkContext.addPyFile(path)
    _SHIPPED.add(app)


def shared_root(spark: SparkSession) -> str:
    """The folder that executors share: spark.checkpoint.dir, and only where that is unset (tests) one of our own."""
    held = spark.sparkContext._jsc.sc().getCheckpointDir()
    root = spark.conf.get("spark.checkpoint.dir", None) or (held.get() if held.isDefined() else os.path.join(tempfile.gettempdir(), "ranklens-shared"))
    if held.isEmpty():
        spark.sparkContext.setCheckpointDir(root)
    return root


def shared_folder(spark: SparkSession, name: str) -> str:
    return f"{shared_root(spark).rstrip('/')}/ranklens/{name}-{uuid.uuid4().hex}"


@contextmanager
def conf_set(spark: SparkSession, key: str, value: str) -> Iterator[None]:
    """key holds value for the actions within; the session's own setting comes back after."""
    before = spark.conf.get(key, None)
    spark.conf.set(key, value)
    try:
        yield
    finally:
        spark.conf.set(key, before) if before is not None else spark.conf.unset(key)


def shuffles_dropped(spark: SparkSession):
    """What an action within shuffles is deleted at its end, not when the driver happens to collect its garbage."""
    return conf_set(spark, "spark.sql.classic.shuffleDependency.fileCleanup.enabled", "true")


def literal(spark: SparkSession, rows: list[tuple], ddl: str) -> DataFrame:
    """Few rows that the driver has, as a local relation: the optimizer sees them, and no job reads them."""
    schema = to_arrow_schema(StructType.fromDDL(ddl))
    columns = list(zip(*rows, strict=True)) if rows else [()] * len(schema)
    return spark.createDataFrame(pa.Table.from_arrays([pa.array(c, f.type) for c, f in zip(columns, schema, strict=True)], schema=schema))


def cut(df: DataFrame) -> DataFrame:
    """df materialised in the shared folder, with its lineage cut."""
    shared_root(df.sparkSession)
    return df.checkpoint()
