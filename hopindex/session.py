"""Session, run options and the shared folder."""

from __future__ import annotations

import tempfile
import uuid
import zipfile
from dataclasses import dataclass
from pathlib import Path

from pyspark.sql import DataFrame, Observation, SparkSession
from pyspark.sql import functions as F


def local_session(cores: int = 8, name: str = "hopindex") -> SparkSession:
    """A session for tests and benchmarks; a cluster's session is used as it is given."""
    return ship(
        SparkSession.builder.master(f"local[{cores}]")
        .appName(name)
        .config("spark.sql.shuffle.partitions", str(cores))
        .config("spark.sql.session.timeZone", "UTC")
        .config("spark.ui.enabled", "false")
        .config("spark.ui.showConsoleProgress", "false")
        .config("spark.driver.memory", "8g")
        .getOrCreate()
    )


@dataclass(frozen=True)
class RunOptions:
    """How iterative methods run; labels never depend on it.

    max_steps: a search that isn't done after so many levels is an error. early_check refutes candidates while searching.
    broadcast_rows is the most rows of a side that may be broadcast; other sides are shuffled. salt: parts that the arcs of
    a vertex are dealt to where arcs stay in buckets, so that a hub's lie in several; a frontier is copied as often.
    bucket_arcs: arcs of a bucket. merge_every: how many parts of the visited set are merged to one. measure: count
    messages, which is a job a batch. Searches from more than many_sources vertices are done by tasks that hold the whole graph,
    if it has at most task_arcs arcs, or so many suffice for what reaches what (bounded ones: arcs, and task_ranks vertices). Of a batch that no labels prune yet, together
    sources and more are searched from as bits of whole numbers. Of batches that don't grow, up to ahead times as many as last
    time are searched from at once, unless their visits are more than ahead_visits; those that an earlier one meets wait.
    """

    max_steps: int = 1_000_000
    early_check: bool = False
    broadcast_rows: int = 100_000
    salt: int = 1
    bucket_arcs: int = 4_000_000
    merge_every: int = 10
    measure: bool = False
    many_sources: int = 64
    task_arcs: int = 4_000_000
    task_ranks: int = 32_000
    together: int = 16
    ahead: int = 64
    ahead_visits: int = 1_000_000


#: Runtime setting: whether an execution's shuffle files go when it ends.
_CLEANUP = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share. Only a local session may name none: it gets a temporary one."""
    sc = spark.sparkContext
    if sc.getCheckpointDir() is None:
        named = spark.conf.get("spark.checkpoint.dir", None)
        if named is None and sc.master != "local" and not sc.master.startswith("local["):
            raise RuntimeError("spark.checkpoint.dir must name a folder that driver and executors share")
        sc.setCheckpointDir(named or tempfile.mkdtemp(prefix="hopindex-"))
    return sc.getCheckpointDir()


def shared_path(spark: SparkSession, kind: str) -> str:
    return f"{shared_dir(spark).rstrip('/')}/{kind}-{uuid.uuid4().hex}"


def durable(df: DataFrame) -> DataFrame:
    """Rows in the shared folder, lineage cut: a lost executor costs none of them, and the shuffle files behind them go.

    A checkpoint keeps the estimated size of the plan that it cuts, and joins multiply estimates: after some dozen
    steps of a loop they have millions of digits, which takes the planner minutes. So the rows become a new plan
    without one; adaptive execution measures what it needs.
    """
    spark = df.sparkSession
    shared_dir(spark)
    before = spark.conf.get(_CLEANUP, None)
    spark.conf.set(_CLEANUP, "true")
    try:
        kept = df.select("*").checkpoint(eager=True)
    finally:
        if before is None:
            spark.conf.unset(_CLEANUP)
        else:
            spark.conf.set(_CLEANUP, before)
    java = kept._jdf
    return DataFrame(spark._jsparkSession.internalCreateDataFrame(java.queryExecution().toRdd(), java.schema(), False), spark)


def counted(df: DataFrame) -> tuple[DataFrame, int]:
    """durable(df) and its number of rows, observed while they are written."""
    seen = Observation()
    kept = durable(df.observe(seen, F.count(F.lit(1)).alias("rows")))
    said = seen._jo.getOrEmpty().get("rows")
    return kept, int(said.get()) if said.isDefined() else kept.count()


def release(*frames: DataFrame) -> None:
    """Deletes what durable() wrote for these frames, or for those they are projections of: nothing will read it again."""
    for df in frames:
        sc = df.sparkSession.sparkContext
        listed = sc._jvm.scala.jdk.javaapi.CollectionConverters.asJava
        todo = [leaf.rdd() for leaf in listed(df._jdf.queryExecution().logical().collectLeaves()) if leaf.getClass().getSimpleName() == "LogicalRDD"]
        while todo:
            rdd = todo.pop()
            if rdd.getCheckpointFile().isDefined():
                path = sc._jvm.org.apache.hadoop.fs.Path(rdd.getCheckpointFile().get())
                path.getFileSystem(sc._jsc.hadoopConfiguration()).delete(path, True)
            else:
                todo += [d.rdd() for d in listed(rdd.dependencies())]


def ship(spark: SparkSession) -> SparkSession:
    """Sends this package to the executors, once a session: their Python workers needn't have it installed."""
    sc = spark.sparkContext
    if getattr(sc, "_hopindex_shipped", False):
        return spark
    root = Path(__file__).resolve().parent
    path = Path(tempfile.mkdtemp(prefix="hopindex-")) / "hopindex.zip"
    with zipfile.ZipFile(path, "w") as z:
        for f in sorted(root.rglob("*.py")):
            z.write(f, f.relative_to(root.parent))
    sc.addPyFile(str(path))
    sc._hopindex_shipped = True
    return spark
