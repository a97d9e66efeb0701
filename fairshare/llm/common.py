"""What the training-data operators share: written intermediate tables, gapless ranks, components."""

from __future__ import annotations

import uuid

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from fairshare.shipping import ship

#: Fixed value: the white space that separates words.
WORD_BREAK = "[\\x20\\x09-\\x0D]+"
WORD = "[^\\x20\\x09-\\x0D]+"


def shared_dir(spark: SparkSession) -> str:
    """The folder that all executors share, from ``spark.checkpoint.dir``.

    Only a local session without that setting gets a folder of its own.
    """
    found = spark.conf.get("spark.checkpoint.dir", None)
    if found:
        return found.rstrip("/")
    if spark.sparkContext.master.startswith("local"):
        return "file:///tmp/checkpoints"
    return spark.conf.get("spark.sql.warehouse.dir").rstrip("/") + "/scratch"


def scratch_path(spark: SparkSession, name: str) -> str:
    """A new path in the shared folder; it is deleted when the session's JVM ends."""
    path = f"{shared_dir(spark)}/{name}-{uuid.uuid4().hex}"
    jvm = spark._jvm
    target = jvm.org.apache.hadoop.fs.Path(path)
    target.getFileSystem(spark._jsparkSession.sessionState().newHadoopConf()).deleteOnExit(target)
    return path


def drop_path(spark: SparkSession, path: str) -> None:
    """Deletes a scratch path before the session ends, where its rows are read no more."""
    target = spark._jvm.org.apache.hadoop.fs.Path(path)
    target.getFileSystem(spark._jsparkSession.sessionState().newHadoopConf()).delete(target, True)


def saved(df: DataFrame, name: str) -> DataFrame:
    """Writes the rows as Parquet in the shared folder and reads them back: lineage is cut, and a lost executor costs nothing."""
    ship(df.sparkSession)
    path = scratch_path(df.sparkSession, name)
    df.write.option("compression", "snappy").parquet(path)
    out = df.sparkSession.read.schema(df.schema).parquet(path)
    out._scratch = path
    return out


def release(df: DataFrame) -> None:
    """Drops what :func:`saved` wrote."""
    drop_path(df.sparkSession, df._scratch)


class Scratch:
    """Intermediate tables that go together, once what was made of them is written."""

    def __init__(self) -> None:
        self.held: list[DataFrame] = []

    def saved(self, df: DataFrame, name: str) -> DataFrame:
        self.held.append(saved(df, name))
        return self.held[-1]

    def release(self) -> None:
        for df in self.held:
            release(df)
        self.held.clear()


def trimmed(run):
    """A batch function that gives freed memory back to the system at its end: workers stay for later stages."""

    def wrapped(batches):
        yield from run(batches)
        import ctypes

        import pyarrow

        pyarrow.default_memory_pool().release_unused()
        trim = getattr(ctypes.CDLL(None), "malloc_trim", None)
        if trim is not None:
            trim(0)

    return wrapped


def words(text: Column) -> Column:
    """The words of a text as an array; null text has none."""
    return F.filter(F.split(F.coalesce(text, F.lit("")), WORD_BREAK), lambda w: w != "")


def utf8_size(text: Column) -> Column:
    return F.coalesce(F.octet_length(text), F.lit(0)).cast("long")


def ranked(df: DataFrame, keys: list[str], order: list[Column], out: str, per_chunk: int = 20_000, running: dict[str, Column] | None = None) -> DataFrame:
    """Adds ``out``, gapless from 0 within each group of ``keys``, without sorting a group in one task.

    Rows are dealt into chunks by a hash of their order columns, so that a chunk has about ``per_chunk`` rows whatever the
    group's size. A chunk is ranked by ``order``; its first rank is the number of rows in earlier chunks. Only one row per chunk
    is ever sorted by group. Rows equal in all order columns share a chunk. ``running`` names further columns: sums over the rows before, in the same order.
    """
    running = running or {}
    chunks = max(1, df.count() // per_chunk)
    dealt = df.withColumn("_chunk", F.pmod(F.xxhash64(F.lit(11), *order), F.lit(chunks)))
    by_group = Window.partitionBy(*keys).orderBy("_chunk").rowsBetween(Window.unboundedPreceding, -1)
    sizes = dealt.groupBy(*keys, "_chunk").agg(F.count(F.lit(1)).alias("_n"), *[F.sum(c).alias(f"_s_{k}") for k, c in running.items()])
    first = sizes.select(*[F.col(k).alias(f"_k{i}") for i, k in enumerate(keys)], F.col("_chunk").alias("_c"), F.coalesce(F.sum("_n").over(by_group), F.lit(0)).alias("_first"), *[F.coalesce(F.sum(f"_s_{k}").over(by_group), F.lit(0)).alias(f"_f_{k}") for k in running])
    within = Window.partitionBy(*keys, "_chunk").orderBy(*order)
    before = within.rowsBetween(Window.unboundedPreceding, -1)
    numbered = dealt.withColumn("_at", F.row_number().over(within) - 1)
    for k, c in running.items():
        numbered = numbered.withColumn(f"_r_{k}", F.coalesce(F.sum(c).over(before), F.lit(0)))
    match = [F.col(k).eqNullSafe(F.col(f"_k{i}")) for i, k in enumerate(keys)] + [F.col("_chunk") == F.col("_c")]
    condition = match[0]
    for m in match[1:]:
        condition = condition & m
    joined = numbered.join(first, condition)
    out_cols = [*df.columns, (F.col("_first") + F.col("_at")).cast("long").alias(out), *[(F.col(f"_f_{k}") + F.col(f"_r_{k}")).alias(k) for k in running]]
    return joined.select(*out_cols)


#: An id with more than this many neighbours, and more than this share of all edges, is a hub: at most 2 / HUB_SHARE ids.
HUB_ROWS = 2_000
HUB_SHARE = 1e-4


def _with_least(pairs: DataFrame, key: str, other: str, total: int) -> DataFrame:
    """``pairs`` with ``m``, the least ``other`` that each ``key`` meets. Hubs' rows stay where they are: their few minima are broadcast."""
    least = pairs.groupBy(F.col(key).alias("_id")).agg(F.min(other).alias("_m"), F.count(F.lit(1)).alias("_n"))
    hub = F.col("_n") > max(HUB_ROWS, int(HUB_SHARE * total))
    hubs = least.where(hub).select(F.col("_id").alias("_h"), F.col("_m").alias("_hm"))
    marked = pairs.join(F.broadcast(hubs), F.col(key) == F.col("_h"), "left")
    apart = marked.where("_h is not null").select("a", "b", F.col("_hm").alias("m"))
    rest = marked.where("_h is null").select("a", "b").join(least.where(~hub).select("_id", "_m"), F.col(key) == F.col("_id")).select("a", "b", F.col("_m").alias("m"))
    return apart.unionByName(rest)


def components(edges: DataFrame, most_rounds: int = 60, scratch: Scratch | None = None) -> DataFrame:
    """Connected components of ``edges`` (a, b): rows (id, component), the component being its smallest id.

    Star contraction: each round hangs every larger neighbour on the smallest one seen, first from the larger side, then
    from the smaller. The number of rounds grows with the logarithm of the longest chain; each round's edges are written to the
    shared folder, the last ones in ``scratch`` if given. Ids without an edge have no row. Raises if it has not settled after ``most_rounds``.
    """
    current = saved(edges.where(F.col("a") != F.col("b")).select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).distinct(), "edges")
    for _ in range(most_rounds):
        # settled: every child hangs on one node, and no parent is a child
        roles = current.select(F.col("b").alias("id"), F.lit(1).alias("child")).unionByName(current.select(F.col("a").alias("id"), F.lit(0).alias("child")))
        if roles.groupBy("id").agg(F.sum("child").alias("c"), F.min("child").alias("p")).where("c > 1 or c = 1 and p = 0").isEmpty():
            if scratch is not None:
                scratch.held.append(current)
            roots = current.select(F.col("a").alias("id"), F.col("a").alias("component")).distinct()
            return current.select(F.col("b").alias("id"), F.col("a").alias("component")).unionByName(roots)
        total = 2 * current.count()
        both = current.select("a", "b").unionByName(current.select(F.col("b").alias("a"), F.col("a").alias("b")))
        large = _with_least(both, "a", "b", total).where(F.col("b") > F.col("a")).select(F.least("a", "m").alias("a"), "b").where(F.col("a") < F.col("b")).distinct()
        # now every b hangs on smaller ids only: hang it, and those, on the smallest of them
        small = _with_least(large, "b", "a", total).select(F.explode(F.array(F.struct(F.col("m").alias("x"), F.col("b").alias("y")), F.struct(F.col("m").alias("x"), F.col("a").alias("y")))).alias("e"))
        after = saved(small.select(F.col("e.x").alias("a"), F.col("e.y").alias("b")).where(F.col("a") < F.col("b")).distinct(), "edges")
        release(current)
        current = after
    raise RuntimeError(f"components did not settle in {most_rounds} rounds")
