"""What the operators of this folder share: cutting lineage in the cluster's shared folder, inputs, components."""

from __future__ import annotations

import ctypes
import tempfile
import uuid
from collections.abc import Callable, Iterator

import pyarrow as pa
from py4j.protocol import Py4JJavaError
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: Edges that one worker holds at a time while it thins them out.
FOREST_EDGES = 500_000
#: Rounds after which linking is taken to hang; each round at least halves the depth of what is left.
MOST_ROUNDS = 60


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_folder(spark: SparkSession) -> str:
    """The folder that driver and executors share. A local one only where the session names none and has no other machine, as in tests; else it has to be named."""
    sc = spark.sparkContext
    folder = sc.getConf().get("spark.checkpoint.dir") or sc.getCheckpointDir()
    if not folder:
        if not sc.master.startswith("local"):
            raise RuntimeError("spark.checkpoint.dir has to name a folder that driver and executors share")
        folder = tempfile.mkdtemp(prefix="rankweave-")
    if not sc.getCheckpointDir():
        sc.setCheckpointDir(folder)
    return folder.rstrip("/")


#: Tables and checkpoints in the shared folder that aren't removed yet, oldest first.
MADE: list[str] = []


def scratch(spark: SparkSession, what: str) -> str:
    """A new path in the shared folder."""
    path = f"{shared_folder(spark)}/{what}-{uuid.uuid4().hex}"
    MADE.append(path)
    return path


def remove(spark: SparkSession, path: str) -> None:
    jvm = spark._jvm
    at = jvm.org.apache.hadoop.fs.Path(path)
    at.getFileSystem(spark._jsc.hadoopConfiguration()).delete(at, True)
    if path in MADE:
        MADE.remove(path)


def sweep(spark: SparkSession, since: int = 0) -> None:
    """Remove what operators have left in the shared folder: tables from the ``since``-th on. What reads them has to be written by then."""
    for path in MADE[since:]:
        remove(spark, path)


def settled(df: DataFrame) -> DataFrame:
    """The same rows from a checkpoint in the shared folder: lost executors cost no recomputation, plans start anew. ``sweep`` removes it."""
    shared_folder(df.sparkSession)
    out = df.checkpoint()
    file = out._jdf.queryExecution().logical().rdd().getCheckpointFile()
    if file.isDefined():
        MADE.append(file.get())
    return out


def release(spark: SparkSession) -> bool:
    """Let Spark's cleaner drop the shuffle files of what is settled. It goes by what the driver's collector finds unreachable, which by itself may take half an hour.

    Then the driver's allocator returns what compiling many plans has left in it, some hundreds of MB that no collector sees; whether it could: older JVMs have no such command.
    """
    jvm, gateway = spark._jvm, spark.sparkContext._gateway
    jvm.System.gc()
    server, name = jvm.java.lang.management.ManagementFactory.getPlatformMBeanServer(), jvm.javax.management.ObjectName("com.sun.management:type=DiagnosticCommand")
    # the server's class is hidden, its interface isn't
    invoke = next(m for m in jvm.java.lang.Class.forName("javax.management.MBeanServer").getMethods() if m.getName() == "invoke")
    said = gateway.new_array(jvm.Object, 4)
    said[0], said[1] = name, "systemTrimNativeHeap"
    try:
        invoke.invoke(server, said)
    except Py4JJavaError:
        return False
    return True


def slim(spark: SparkSession) -> None:
    """Let every executor collect its garbage and give the room back, generated classes and buffers with it: else a heap stays as large as a former stage has made it, and the next one's workers come on top. A task for each core, none of which waits for data; twice, as the first time finds what the second can free."""
    n = spark.sparkContext.defaultParallelism
    for _ in range(2):
        spark.range(0, n, 1, n).select(F.reflect(F.lit("java.lang.System"), F.lit("gc")).alias("done")).write.format("noop").mode("overwrite").save()


def parallel(spark: SparkSession) -> int:
    """Tasks that keep the cluster busy."""
    return max(spark.sparkContext.defaultParallelism, int(spark.conf.get("spark.sql.shuffle.partitions")))


def dealt(df: DataFrame) -> DataFrame:
    """The same rows over at least as many tasks as the cluster runs: a small table's rows may be about to grow by far."""
    return df.repartition(parallel(df.sparkSession))


#: Rows up to which a table of ids goes to every task: some 100 bytes each there, 64 MB or so in all.
FEW = 600_000


def few(df: DataFrame, rows: int) -> DataFrame:
    """With a broadcast hint if ``rows`` rows, which the caller has counted, are few enough."""
    return F.broadcast(df) if rows <= FEW else df


def once(documents: DataFrame) -> DataFrame:
    """Rows that repeat both doc_id and text come once, whichever of them. Only rows whose doc_id repeats are shuffled with their texts."""
    again = settled(documents.where("doc_id IS NOT NULL").groupBy("doc_id").count().where("count > 1").select("doc_id"))
    n = again.count()
    if not n:
        return documents
    several = documents.join(few(again, n), "doc_id", "left_semi").dropDuplicates(["doc_id", "text"])
    return documents.join(few(again, n), "doc_id", "left_anti").unionByName(several)


#: Lengths that one step of ``starts`` sums in a row.
STRETCH = 256


def let(value: Column, body: Callable[[Column], Column]) -> Column:
    """body of a value that is worked out once."""
    return F.transform(F.array(value), body)[0]


def starts(lengths: Column) -> Column:
    """By place, the sum of the lengths before. In two levels, as an array that grows by appending is copied every time."""
    none = F.lit([]).cast("array<int>")

    def summed(a: Column) -> Column:
        add = lambda acc, n: F.struct((acc["at"] + n).alias("at"), F.array_append(acc["seen"], acc["at"]).alias("seen"))
        return F.aggregate(a, F.struct(F.lit(0).alias("at"), none.alias("seen")), add)

    def of(all_: Column) -> Column:
        cut = F.transform(F.sequence(F.lit(0), F.floor((F.size(all_) - 1) / STRETCH).cast("int")), lambda b: summed(F.slice(all_, b * STRETCH + 1, STRETCH)))
        return let(cut, lambda parts: F.flatten(F.zip_with(parts, summed(F.transform(parts, lambda p: p["at"]))["seen"], lambda p, before: F.transform(p["seen"], lambda x: x + before))))

    return let(lengths, lambda x: F.when(F.size(x) > STRETCH, of(x)).when(F.size(x) > 0, summed(x)["seen"]).otherwise(none))


def relieve() -> None:
    """Give back what this worker has freed: workers live on from stage to stage, and their allocators keep what they had at most."""
    pa.default_memory_pool().release_unused()
    trim = getattr(ctypes.CDLL(None), "malloc_trim", None)
    if trim:
        trim(0)


def forest(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """For mapInArrow over (a, b): of each FOREST_EDGES edges, one (hi, lo) row for every node that isn't its tree's smallest."""
    parent: dict[int, int] = {}
    held = 0

    def root(x: int) -> int:
        top = x
        while (up := parent.get(top, top)) != top:
            top = up
        while x != top:
            parent[x], x = top, parent.get(x, x)
        return top

    def flush() -> Iterator[pa.RecordBatch]:
        rows = [(x, root(x)) for x in list(parent)]
        rows = [(x, r) for x, r in rows if x != r]
        for at in range(0, len(rows), 50_000):
            hi, lo = zip(*rows[at : at + 50_000], strict=True)
            yield pa.RecordBatch.from_arrays([pa.array(hi, pa.int64()), pa.array(lo, pa.int64())], ["hi", "lo"])
        parent.clear()

    for batch in batches:
        for a, b in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
            x, y = root(a), root(b)
            if x != y:
                parent[max(x, y)] = min(x, y)
        held += batch.num_rows
        if held >= FOREST_EDGES:
            yield from flush()
            held = 0
    yield from flush()


def components(edges: DataFrame, at_once: int = 0) -> DataFrame:
    """Connected components of (a, b) rows of longs: (node, component), component the smallest node, for each node that is no smallest.

    Links are thinned out inside every task first (a forest has the same components), so pairs of a
    dense group are never shuffled. Then every round points each node at its smallest neighbour and
    that neighbour's own smallest; both are a join and a map-side combined aggregate. No edge reaches the driver.
    If no more than ``at_once`` edges are left, FOREST_EDGES at most, one task's forest is the answer, and there are no rounds.
    """
    spark, mark = edges.sparkSession, len(MADE)
    state = settled(edges.mapInArrow(forest, "hi long, lo long").groupBy("hi", "lo").agg(F.lit(True).alias("moved")))
    if at_once and state.count() <= min(at_once, FOREST_EDGES):
        state = settled(state.select("hi", "lo").coalesce(1).mapInArrow(forest, "hi long, lo long"))
        for path in MADE[mark:-1]:
            remove(spark, path)
        return state.select(F.col("hi").alias("node"), F.col("lo").alias("component"))
    for _ in range(MOST_ROUNDS):
        for path in MADE[mark:-1]:  # a former round's table has been read for the last time
            remove(spark, path)
        if not state.agg(F.max("moved")).first()[0]:
            return state.select(F.col("hi").alias("node"), F.col("lo").alias("component"))
        least = state.groupBy("hi").agg(F.min("lo").alias("least"))
        pulled = state.join(least, "hi").select(
            F.explode(
                F.when(
                    F.col("lo") == F.col("least"),
                    F.array(F.struct("hi", F.col("least").alias("lo"), F.lit(False).alias("moved"))),
                ).otherwise(
                    F.array(
                        F.struct("hi", F.col("least").alias("lo"), F.lit(True).alias("moved")),
                        F.struct(F.col("lo").alias("hi"), F.col("least").alias("lo"), F.lit(True).alias("moved")),
                    )
                )
            ).alias("e")
        )
        pulled = pulled.groupBy(F.col("e.hi").alias("hi"), F.col("e.lo").alias("lo")).agg(F.max("e.moved").alias("moved"))
        above = pulled.groupBy(F.col("hi").alias("lo")).agg(F.min("lo").alias("above"))
        state = settled(
            pulled.join(above, "lo", "left")
            .select("hi", F.coalesce("above", "lo").alias("lo"), (F.col("moved") | F.col("above").isNotNull()).alias("moved"))
            .groupBy("hi", "lo")
            .agg(F.max("moved").alias("moved"))
        )
    raise RuntimeError(f"components did not settle in {MOST_ROUNDS} rounds")
