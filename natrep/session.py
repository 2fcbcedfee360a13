"""Session helpers: a local session for tests and benches, and making this package importable on the executors."""

from __future__ import annotations

import os
import tempfile
import zipfile
from pathlib import Path

from pyspark.sql import DataFrame, SparkSession

ROOT = Path(__file__).resolve().parent.parent


def local_session(cpus: int | str = 8, memory: str = "8g", partitions: int = 8) -> SparkSession:
    spark = (
        SparkSession.builder.master(f"local[{cpus}]")
        .config("spark.sql.shuffle.partitions", str(partitions))
        .config("spark.driver.memory", memory)
        .config("spark.sql.session.timeZone", "UTC")
        .config("spark.ui.enabled", "false")
        .config("spark.ui.showConsoleProgress", "false")
        .getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    return spark


def ship_package(spark: SparkSession) -> None:
    """Sends this package's modules to the Python workers, unless they find it by PYTHONPATH."""
    context = spark.sparkContext
    if getattr(context, "_natrep_shipped", False):
        return
    on_path = {os.path.realpath(p) for p in os.environ.get("PYTHONPATH", "").split(os.pathsep) if p}
    if str(ROOT) not in on_path:
        archive = Path(tempfile.mkdtemp(prefix="natrep")) / "natrep.zip"
        with zipfile.ZipFile(archive, "w", zipfile.ZIP_DEFLATED) as z:
            for p in sorted((ROOT / "natrep").rglob("*.py")):
                z.write(p, p.relative_to(ROOT))
        context.addPyFile(str(archive))
    context._natrep_shipped = True


def checkpoint_dir(spark: SparkSession) -> str:
    """The shared folder that the cluster names; one is set only where none is (tests, local runs)."""
    context = spark.sparkContext
    current = context.getCheckpointDir()
    if not current:
        configured = spark.conf.get("spark.checkpoint.dir", None)
        if not configured and not (context.master or "").split("[")[0] == "local":
            raise RuntimeError("spark.checkpoint.dir must name a folder that the driver and all executors share")
        context.setCheckpointDir(configured or f"file://{tempfile.mkdtemp(prefix='natrep-checkpoint')}")
    return context.getCheckpointDir()


#: Rows up to which a table that has a row for each rank and distance is held by the driver.
SETTLED_ROWS = 1 << 20


def settled(df: DataFrame, rows: int) -> DataFrame:
    """The table computed once. rows: a bound on its rows; small ones become part of the plan, others a checkpoint."""
    checkpoint_dir(df.sparkSession)
    return df.sparkSession.createDataFrame(df.toArrow(), df.schema) if rows <= SETTLED_ROWS else df.checkpoint()
