"""Session helpers."""

from __future__ import annotations

import atexit
import contextlib
import os
import shutil
import tempfile
import zipfile
from collections.abc import Iterator

from pyspark.sql import DataFrame, SparkSession

_shipped: set[str] = set()


def ship_package(spark: SparkSession) -> None:
    """Hands this package to the executors, once for each application."""
    app = spark.sparkContext.applicationId
    if app in _shipped:
        return
    root = os.path.dirname(os.path.abspath(__file__))
    made = os.path.join(tempfile.mkdtemp(prefix="featshard-ship-"), "featshard.zip")
    with zipfile.ZipFile(made, "w") as z:
        for folder, _, names in os.walk(root):
            for name in sorted(names):
                if name.endswith(".py"):
                    full = os.path.join(folder, name)
                    z.write(full, os.path.join("featshard", os.path.relpath(full, root)))
    spark.sparkContext.addPyFile(made)
    _shipped.add(app)


#: Conditions under which joins on (part_id, feature_id) keep the model where it is.
LOOP_CONF = {
    "spark.sql.requireAllClusterKeysForCoPartition": "false",
    "spark.sql.adaptive.enabled": "false",
    "spark.sql.autoBroadcastJoinThreshold": "-1",
}


@contextlib.contextmanager
def loop_conf(spark: SparkSession, shards: int | None = None) -> Iterator[None]:
    """Sets the training loop's runtime settings (and as many shuffle partitions as ``shards``, so that
    a model that moves meets its shard) and puts the old ones back."""
    wanted = LOOP_CONF | ({"spark.sql.shuffle.partitions": str(shards)} if shards else {})
    old = {k: spark.conf.get(k, None) for k in wanted}
    try:
        for k, v in wanted.items():
            spark.conf.set(k, v)
        yield
    finally:
        for k, v in old.items():
            spark.conf.unset(k) if v is None else spark.conf.set(k, v)


def ensure_checkpoint_dir(spark: SparkSession) -> str:
    """The shared folder named by the session; one of our own only where none is named."""
    sc = spark.sparkContext
    named = sc.getConf().get("spark.checkpoint.dir") or spark.conf.get("spark.checkpoint.dir", None)
    if sc._jsc.sc().getCheckpointDir().isEmpty():
        if not named and not sc.master.startswith("local"):
            raise RuntimeError("set spark.checkpoint.dir to a folder that the driver and all executors share")
        sc.setCheckpointDir(named or f"file://{_own_dir(sc.applicationId)}")
    return named or sc._jsc.sc().getCheckpointDir().get()


_dirs: dict[str, str] = {}


def _own_dir(app: str) -> str:
    if app not in _dirs:
        _dirs[app] = tempfile.mkdtemp(prefix="featshard-")
        atexit.register(shutil.rmtree, _dirs[app], ignore_errors=True)
    return _dirs[app]


def checkpointed(df: DataFrame) -> DataFrame:
    """Cuts lineage with a reliable checkpoint, which keeps the partitioning and outlives executors. The
    rows are kept while they are written, so that they are made once."""
    ensure_checkpoint_dir(df.sparkSession)
    held = df.persist()
    try:
        return held.checkpoint()
    finally:
        held.unpersist()
