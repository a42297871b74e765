"""What the session gives: the shared folder, and tables cut off from their lineage."""

from __future__ import annotations

import os
import tempfile
import time
import uuid
import zipfile

from py4j.protocol import Py4JError
from pyspark.sql import DataFrame, SparkSession

ROOT = os.path.dirname(os.path.dirname(os.path.abspath(__file__)))


#: Paths that this driver has made in the shared folder, for cleanup().
_made: list[str] = []


def is_local(spark: SparkSession) -> bool:
    """Whether driver and executors are on one machine."""
    return spark.sparkContext.master.startswith("local")


def archive(folder: str) -> str:
    """The package as a zip file in a folder."""
    path = os.path.join(folder, "spellgraph-package.zip")
    with zipfile.ZipFile(path, "w", zipfile.ZIP_DEFLATED) as z:
        for base, _, names in os.walk(os.path.join(ROOT, "spellgraph")):
            for name in sorted(names):
                if name.endswith(".py"):
                    full = os.path.join(base, name)
                    z.write(full, os.path.relpath(full, ROOT))
    return path


def ready(spark: SparkSession) -> SparkSession:
    """Lets Python workers of this session import the package: by path on one machine, else as a file that Spark sends them; and
    bounds the Arrow batches that they get."""
    context = spark.sparkContext
    if spark.conf.get(_BATCHES).rstrip("b") == str(64 << 20):  # as Spark has it; a user's own stays
        spark.conf.set(_BATCHES, str(BATCH_BYTES))
    env = context.environment
    if not is_local(spark):
        if not getattr(context, "_spellgraph_sent", False):
            context.addPyFile(archive(tempfile.mkdtemp(prefix="spellgraph-")))
            context._spellgraph_sent = True
    elif ROOT not in env.get("PYTHONPATH", "").split(os.pathsep):
        env["PYTHONPATH"] = os.pathsep.join(filter(None, [env.get("PYTHONPATH", ""), ROOT]))
    rest(spark)
    return spark


#: Bytes of an Arrow batch that goes to a Python worker; texts can be long, and Spark's own bound is many times this.
BATCH_BYTES = 8 << 20
_BATCHES = "spark.sql.execution.arrow.maxBytesPerBatch"


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share: spark.checkpoint.dir. Where it is unset, a folder of our own on a single machine,
    RuntimeError on a cluster, whose executors wouldn't see it."""
    context = spark.sparkContext
    named = context.getConf().get("spark.checkpoint.dir") or context.getCheckpointDir()
    if not named:
        if not is_local(spark):
            raise RuntimeError("set spark.checkpoint.dir to a folder that driver and executors share")
        context.setCheckpointDir(tempfile.mkdtemp(prefix="spellgraph-"))
        named = context.getCheckpointDir()
    return named.rstrip("/")


def fresh_path(spark: SparkSession, name: str) -> str:
    path = f"{shared_dir(spark)}/{name}-{uuid.uuid4().hex}"
    _made.append(path)
    return path


def cleanup(spark: SparkSession) -> int:
    """Removes everything that this driver has made in the shared folder; how many paths. Call it when no frame that was returned is
    read any more."""
    n = len(_made)
    while _made:
        delete(spark, _made.pop())
    return n


#: Seconds between two times that the driver's JVM gives memory back.
REST_SECONDS = 3.0
_rested = float("-inf")


def rest(spark: SparkSession) -> bool:
    """Whether the driver's JVM has returned to the system what its native allocator holds but doesn't use, mostly of its compiler's and
    its many threads; at most once in REST_SECONDS. JVMs without that command stay as they are."""
    global _rested
    if time.monotonic() - _rested < REST_SECONDS:
        return False
    _rested = time.monotonic()
    context = spark.sparkContext
    jvm, array = context._jvm, context._gateway.new_array
    named = jvm.java.lang.Class.forName
    kinds, given = array(jvm.java.lang.Class, 4), array(jvm.java.lang.Object, 4)
    try:
        kinds[0], kinds[1], kinds[2], kinds[3] = (named(x) for x in ("javax.management.ObjectName", "java.lang.String", "[Ljava.lang.Object;", "[Ljava.lang.String;"))
        given[0], given[1] = jvm.javax.management.ObjectName("com.sun.management:type=DiagnosticCommand"), "systemTrimNativeHeap"
        given[2], given[3] = array(jvm.java.lang.Object, 1), array(jvm.java.lang.String, 1)
        given[2][0], given[3][0] = array(jvm.java.lang.String, 0), "[Ljava.lang.String;"
        # by the interface's method, as the server's own class isn't open to callers
        named("javax.management.MBeanServer").getMethod("invoke", kinds).invoke(jvm.java.lang.management.ManagementFactory.getPlatformMBeanServer(), given)
    except Py4JError:
        return False
    return True


def materialize(df: DataFrame, name: str) -> DataFrame:
    """Writes df to the shared folder and reads it back: lineage ends there, and lost executors cost nothing before it."""
    spark = df.sparkSession
    path = fresh_path(spark, name)
    df.write.parquet(path)
    rest(spark)
    return spark.read.schema(df.schema).parquet(path)


def delete(spark: SparkSession, df_or_path) -> None:
    """Removes a table made by materialize() (or a path in the shared folder) once nothing reads it any more."""
    paths = [df_or_path] if isinstance(df_or_path, str) else {f.rsplit("/", 1)[0] for f in df_or_path.inputFiles()}
    jvm = spark.sparkContext._jvm
    for path in paths:
        p = jvm.org.apache.hadoop.fs.Path(path)
        p.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(p, True)
