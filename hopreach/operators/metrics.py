"""Cost and accuracy measures."""

from __future__ import annotations

import threading
import time
import uuid
from collections.abc import Callable
from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from hopreach.operators.components import condense, strong_components
from hopreach.operators.graph import Graph
from hopreach.operators.index import HopIndex, build_index, save
from hopreach.operators.orders import second_order, two_orders
from hopreach.operators.unfold import ROOT
from hopreach.plans.rounds import settled, shared_folder

#: Integers of four bytes, six for a vertex and two for an echo.
CELL_BYTES, VERTEX_CELLS, ECHO_CELLS = 4, 6, 2


def index_cells(index: HopIndex) -> DataFrame:
    """(metric, value): vertices, echoes, cells, and bytes by the linear size model."""
    n = index.vertices.agg(F.count("*").alias("n"))
    e = index.tree.where("is_echo").agg(F.count("*").alias("e"))
    cells = F.col("n") * VERTEX_CELLS + F.col("e") * ECHO_CELLS
    rows = F.array(*(F.struct(F.lit(m).alias("metric"), v.cast("long").alias("value")) for m, v in (("vertices", F.col("n")), ("echoes", F.col("e")), ("cells", cells), ("bytes", cells * CELL_BYTES))))
    return n.crossJoin(e).select(F.inline(rows))


def index_summary(index: HopIndex, raw: DataFrame) -> DataFrame:
    """(metric, value): vertices and edges counted in the raw edges (src, dst) that the index
    was built from; roots, echoes and components counted in the index."""
    edges = raw.where("src is not null and dst is not null and src != dst").select("src", "dst").distinct()
    ends = edges.select(F.explode(F.array("src", "dst")).alias("x")).distinct()
    rows = {
        "vertices": ends, "edges": edges, "roots": index.tree.where(F.col("parent") == ROOT), "echoes": index.tree.where("is_echo"),
        "components": index.vertices.select("comp").distinct(),
    }
    return reduce(DataFrame.union, (x.agg(F.count(F.lit(1)).alias("value")).select(F.lit(m).alias("metric"), "value") for m, x in rows.items()))


def tree_identities(index: HopIndex) -> DataFrame:
    """(identity, holds): nodes are edges of the augmented graph plus one; one primary a vertex."""
    nodes, primaries = index.tree.count() + 1, index.tree.where("not is_echo").count()
    edges = index.meta["edges"] + index.meta["roots"]
    once = index.tree.where("not is_echo").select("vid").distinct().count()
    rows = [("nodes = edges + 1", nodes == edges + 1), ("one primary a vertex", primaries == once == index.meta["vertices"])]
    return index.tree.sparkSession.createDataFrame(rows, "identity string, holds boolean")


def agreement(answers: DataFrame, truth: DataFrame) -> DataFrame:
    """(reachable, truth, n): confusion counts of two answers to the same queries."""
    both = answers.select("qid", "reachable").join(truth.select("qid", F.col("reachable").alias("truth")), "qid")
    return both.groupBy("reachable", "truth").agg(F.count("*").alias("n"))


def positive_share(answers: DataFrame) -> DataFrame:
    return answers.groupBy("k").agg(F.count("*").alias("queries"), F.sum(F.col("reachable").cast("long")).alias("positive"))


def geometric_mean(df: DataFrame, column: str) -> DataFrame:
    return df.where(F.col(column) > 0).agg(F.exp(F.avg(F.ln(column))).alias("geometric_mean"))


def timed(run: Callable[[], DataFrame], repeat: int = 1) -> float:
    """Mean seconds of running a plan to its end."""
    began = time.perf_counter()
    for _ in range(repeat):
        run().write.format("noop").mode("overwrite").save()
    return (time.perf_counter() - began) / repeat


def compare_runs(baseline: float, ours: float) -> float:
    return baseline / ours if ours else float("inf")


def timed_build(g: Graph, one_task: int = 0) -> DataFrame:
    """(stage, seconds): components, condensation, orders, and the build of a whole index."""
    marks = [time.perf_counter()]

    def lap() -> float:
        marks.append(time.perf_counter())
        return marks[-1] - marks[-2]

    comp = strong_components(g, one_task=one_task)
    rows = [("components", lap())]
    dag = condense(g, comp)
    dag = Graph(settled(dag.edges), settled(dag.vertices))
    rows.append(("condensation", lap()))
    settled(two_orders(dag, one_task=one_task))
    rows.append(("orders", lap()))
    build_index(g, one_task=one_task)
    rows.append(("whole index", lap()))
    return g.edges.sparkSession.createDataFrame(rows, "stage string, seconds double")


def timed_orders(dag: Graph, first: DataFrame, repeat: int = 1) -> DataFrame:
    """(method, seconds): the second order by stack and by heap, given the first (comp, ord1),
    and both orders layer by layer."""
    timed(lambda: second_order(dag, first, "stack"))  # starts the Python workers
    rows = [(m, timed(lambda m=m: second_order(dag, first, m), repeat)) for m in ("stack", "heap")]
    rows.append(("layers, both orders", timed(lambda: two_orders(dag), repeat)))
    return dag.edges.sparkSession.createDataFrame(rows, "method string, seconds double")


def index_bytes_disk(index: HopIndex) -> DataFrame:
    """(table, bytes, files): what the index takes as Parquet, saved once in the shared folder."""
    spark = index.vertices.sparkSession
    path = f"{shared_folder(spark).rstrip('/')}/sized-{uuid.uuid4().hex}"
    save(index, path)
    root = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    files = root.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration())
    rows = []
    for version in files.listStatus(root):
        if version.getPath().getName().startswith("v-"):
            for table in files.listStatus(version.getPath()):
                held = files.getContentSummary(table.getPath())
                rows.append((table.getPath().getName(), held.getLength(), held.getFileCount()))
    files.delete(root, True)
    return spark.createDataFrame(rows, "table string, bytes long, files long")


def spark_cost(spark: SparkSession, run: Callable[[], DataFrame], limit: float | None = None) -> dict:
    """jobs, stages, tasks and seconds of running a plan, with ``finished`` false if it was
    stopped after ``limit`` seconds. Spark's status store must still hold the jobs."""
    context, group, late = spark.sparkContext, f"cost-{uuid.uuid4().hex}", threading.Event()

    def stop() -> None:
        late.set()
        context.cancelJobGroup(group)

    timer = threading.Timer(limit, stop) if limit else None
    context.setJobGroup(group, "measured", True)
    began = time.perf_counter()
    try:
        if timer:
            timer.start()
        run().write.format("noop").mode("overwrite").save()
    except Exception:
        if not late.is_set():
            raise
    finally:
        if timer:
            timer.cancel()
        context.setLocalProperty("spark.jobGroup.id", None)
    seconds, status = time.perf_counter() - began, context.statusTracker()
    jobs = [j for j in map(status.getJobInfo, status.getJobIdsForGroup(group)) if j]
    stages = [x for x in map(status.getStageInfo, {i for j in jobs for i in j.stageIds}) if x]
    return {"jobs": len(jobs), "stages": len(stages), "tasks": sum(x.numCompletedTasks for x in stages), "seconds": seconds, "finished": not late.is_set()}


def compared(spark: SparkSession, ways: dict[str, Callable[[], DataFrame]], queries: int, limit: float | None = None) -> DataFrame:
    """(way, queries, jobs, tasks, seconds, finished, queries_per_second, speed_up) of ways to
    answer one batch; ``speed_up`` is over the last way."""
    costs = {name: spark_cost(spark, run, limit) for name, run in ways.items()}
    slowest = list(costs.values())[-1]["seconds"]
    rows = [(name, queries, c["jobs"], c["tasks"], c["seconds"], c["finished"], queries / c["seconds"], compare_runs(slowest, c["seconds"])) for name, c in costs.items()]
    return spark.createDataFrame(rows, "way string, queries long, jobs long, tasks long, seconds double, finished boolean, queries_per_second double, speed_up double")
