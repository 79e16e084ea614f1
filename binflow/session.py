"""Sessions and what their executors need."""

from __future__ import annotations

import gc
import os
import tempfile
import uuid
import zipfile

from pyspark.sql import DataFrame, SparkSession

_shipped: set[str] = set()


def build_session(master: str = "local[8]", partitions: int = 8, **conf: str) -> SparkSession:
    """A session for tests and local runs; on a cluster the given session is used as it is."""
    b = SparkSession.builder.master(master).config("spark.sql.shuffle.partitions", str(partitions))
    defaults = {"spark.ui.enabled": "false", "spark.sql.session.timeZone": "UTC", "spark.driver.memory": "8g", "spark.ui.showConsoleProgress": "false"}
    for k, v in (defaults | conf).items():
        b = b.config(k, v)
    spark = b.getOrCreate()
    spark.sparkContext.setLogLevel("ERROR")
    return tuned(spark)


def tuned(spark: SparkSession) -> SparkSession:
    """Lets joins on two keys use a layout that is clustered by one of them: blocks and slots then stay where they are while
    scores come to them. Never set behind a caller's back; results do not depend on it."""
    spark.conf.set("spark.sql.requireAllClusterKeysForCoPartition", "false")
    return spark


def ship(spark: SparkSession) -> SparkSession:
    """Gives the executors' Python workers this package (once an application), as ``--py-files`` would."""
    sc = spark.sparkContext
    if sc.applicationId not in _shipped:
        _shipped.add(sc.applicationId)
        here = os.path.dirname(os.path.abspath(__file__))
        folder = tempfile.mkdtemp(prefix="binflow-")
        with zipfile.ZipFile(path := f"{folder}/binflow_package.zip", "w", zipfile.ZIP_DEFLATED) as z:
            for top, _, names in os.walk(here):
                for name in names:
                    if name.endswith(".py"):
                        full = os.path.join(top, name)
                        z.write(full, os.path.relpath(full, os.path.dirname(here)))
        sc.addPyFile(path)
    return spark


def shared_dir(spark: SparkSession) -> str:
    """The folder all executors share: ``spark.checkpoint.dir``, else the context's checkpoint folder. A local session with
    neither gets a temporary one; on a cluster that is an error, since executors would not see each other's files."""
    sc = spark.sparkContext
    root = spark.conf.get("spark.checkpoint.dir", None) or sc.getConf().get("spark.checkpoint.dir", None) or sc.getCheckpointDir()
    if not root:
        if not sc.master.startswith("local") or sc.master.startswith("local-cluster"):
            raise RuntimeError("spark.checkpoint.dir must name a folder that all executors share")
        sc.setCheckpointDir(f"file://{tempfile.mkdtemp(prefix='binflow-shared-')}")
        root = sc.getCheckpointDir()
    return root.rstrip("/")


def cut(df: DataFrame) -> DataFrame:
    """Materialises ``df`` reliably (Parquet in the shared folder) and forgets its lineage."""
    path = f"{shared_dir(df.sparkSession)}/cut-{uuid.uuid4().hex}"
    df.write.parquet(path)
    out = df.sparkSession.read.schema(df.schema).parquet(path)
    out._cut_path = path
    return out


def discard(*cuts: DataFrame) -> None:
    """Deletes the files of cuts that nothing reads any more (what was made of them has been cut itself)."""
    for df in cuts:
        path = getattr(df, "_cut_path", None)
        if path:
            spark = df.sparkSession
            where = spark._jvm.org.apache.hadoop.fs.Path(path)
            where.getFileSystem(spark._jsparkSession.sessionState().newHadoopConf()).delete(where, True)


def release(spark: SparkSession) -> None:
    """Lets the engine delete the shuffle files of plans that nothing refers to any more, which it does as its objects are collected. Long
    queries that work on one thing after the other would else keep all of them to the end."""
    gc.collect()
    spark._jvm.System.gc()


def table(spark: SparkSession, sf_dir: str, name: str, *columns: str) -> DataFrame:
    """One of the given tables, pruned to ``columns``."""
    df = ship(spark).read.parquet(f"{sf_dir}/{name}.parquet")
    return df.select(*columns) if columns else df


def _moved(df: DataFrame, jsession, spark: SparkSession) -> DataFrame:
    """The same plan under another session's settings."""
    dataset = spark._jvm.org.apache.spark.sql.classic.Dataset
    return DataFrame(dataset.ofRows(jsession, df._jdf.logicalPlan()), spark)


def pinned(df: DataFrame, *keys: str, ready: bool = False) -> DataFrame:
    """A layout: ``df`` clustered by ``keys`` and checkpointed reliably. The checkpoint keeps the clustering, so later joins and
    sums on the keys need no exchange, and an executor that is lost costs no recomputation.

    The rows are dealt out under a copy of the session's settings without adaptive planning, as an adaptive plan would not tell how its
    rows are clustered; what makes them is written first, under the settings as they are, unless it is ``ready`` (a scan of a
    cut with columns added or dropped).
    """
    spark = df.sparkSession
    if not spark.sparkContext.getCheckpointDir():
        spark.sparkContext.setCheckpointDir(shared_dir(spark))
    if not keys:
        return df.checkpoint()
    made = df if ready or hasattr(df, "_cut_path") else cut(df)
    plain = spark._jsparkSession.cloneSession()
    plain.conf().set("spark.sql.adaptive.enabled", "false")
    dealt = _moved(made, plain, spark).repartition(layout_partitions(spark), *keys).checkpoint()
    if made is not df:
        discard(made)
    return _moved(dealt, spark._jsparkSession, spark)


def layout_partitions(spark: SparkSession) -> int:
    """The shuffle partitions that are set; where the engine's own default stands, no more than four for each core."""
    parts = int(spark.conf.get("spark.sql.shuffle.partitions"))
    return min(parts, 4 * spark.sparkContext.defaultParallelism) if parts == 200 else parts
