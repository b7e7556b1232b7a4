"""Where queries put files: a folder that driver and executors share."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import SparkSession


def scratch_folder(spark: SparkSession, name: str) -> str:
    """A new folder under spark.checkpoint.dir, gone with the application; only a session in one process may use a temporary one."""
    context = spark.sparkContext
    shared = spark.conf.get("spark.checkpoint.dir", None) or context.getConf().get("spark.checkpoint.dir")
    if not shared:
        set_by_hand = context._jsc.sc().getCheckpointDir()
        if set_by_hand.isDefined():
            shared = set_by_hand.get()
        elif context.master.startswith("local") and not context.master.startswith("local-cluster"):
            shared = tempfile.mkdtemp(prefix="kbmatch-")
        else:
            raise RuntimeError("spark.checkpoint.dir must name a folder that all executors share")
    root = f"{shared.rstrip('/')}/{name}-{uuid.uuid4().hex}"
    path = spark._jvm.org.apache.hadoop.fs.Path(root)
    system = path.getFileSystem(spark._jsc.hadoopConfiguration())
    system.mkdirs(path)
    system.deleteOnExit(path)  # with the application
    return root
