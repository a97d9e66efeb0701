"""K-d tree sharding: nodes are split at weighted medians along their widest metadata dimension, until leaves reach the target.

A node that stands for s shards is split where s // 2 of s parts of its bytes lie below. The rows of a node are ordered by the
dimension's value, then by a hash of the document's id, then by the id itself, so that ties, hot sources and copies split too. The place
is found by narrowing: all nodes of a level are cut into buckets at once, one aggregation gives the bytes of each bucket, and
only the bucket that holds the median is cut again, until it has so few rows that it can be sorted. The driver sees one row per
node and round, and never more nodes than shards; what it learned goes back as a small broadcast table, one row per node.
Strings stand for their places among the distinct values. A string id is told apart by two 62-bit hashes.

Defined cases: null text weighs 1 byte; null metadata sort first; texts are measured whole, however long; an empty table gives no rows; equal rows (same id and
metadata) may fall on both sides of a cut; further columns are carried through.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from fairshare.llm.common import ranked, saved, utf8_size

#: Buckets that a node is cut into in one round, and rows that one task may sort at the end.
BUCKETS = 2048
SORTABLE = 4096
#: More shards than this are refused: the driver holds a row for each.
MOST_SHARDS = 4096


def ordinal(column: Column) -> Column:
    """A long that orders as a number, a date or a boolean does; null and NaN first."""
    value = column.cast("double")
    return F.when(value.isNull() | F.isnan(value), F.lit(-(2**62))).otherwise(F.greatest(F.lit(-(2.0**61)), F.least(F.lit(2.0**61), value))).cast("long")


def string_ranks(rows: DataFrame, dim: str) -> DataFrame:
    """(_v, _r): the distinct values of a string column and their places in order, null first at 0.

    Values are dealt out by range; a task numbers its own, and the numbers of values in earlier ranges are added.
    """
    values = saved(rows.select(F.col(dim).alias("_v")).distinct().repartitionByRange("_v").withColumn("_p", F.spark_partition_id()), "values")
    before = Window.orderBy("_p").rowsBetween(Window.unboundedPreceding, -1)
    first = values.groupBy("_p").agg(F.count(F.lit(1)).alias("n")).select(F.col("_p").alias("_q"), F.coalesce(F.sum("n").over(before), F.lit(0)).alias("_first"))
    inside = F.row_number().over(Window.partitionBy("_p").orderBy(F.col("_v").asc_nulls_first())) - 1
    return values.withColumn("_i", inside).join(first, F.col("_p") == F.col("_q")).select("_v", (F.col("_first") + F.col("_i")).cast("long").alias("_r"))


def literal_table(spark: SparkSession, columns: dict[str, str], rows: list[tuple]) -> DataFrame:
    """A small table of numbers and nulls as literals of the plan; at most as many rows as nodes."""
    heads = ", ".join(f"CAST({c} AS {k}) AS {c}" for c, k in columns.items())
    if not rows:
        return spark.sql("SELECT " + ", ".join(f"CAST(NULL AS {k}) AS {c}" for c, k in columns.items()) + " WHERE false")
    text = ", ".join("(" + ", ".join("NULL" if v is None else f"{float(v)!r}D" if k == "double" else f"{int(v)}L" for v, k in zip(r, columns.values(), strict=True)) + ")" for r in rows)
    return spark.sql(f"SELECT {heads} FROM VALUES {text} AS t({', '.join(columns)})")


def kd_shards(rows: DataFrame, weight: str, dims: list[str], key: str, shards: int | None = None, target: int | None = None) -> DataFrame:
    """Adds ``shard`` (0 to shards - 1) to ``rows``, balanced by ``weight``. ``target`` weight per leaf sets ``shards`` if given."""
    totals = rows.agg(F.sum(weight)).first()[0] or 0
    shards = shards or max(1, -(-totals // target))
    if shards > MOST_SHARDS:
        raise ValueError(f"{shards} shards; at most {MOST_SHARDS} are kept on the driver, shard the shards beyond")
    spark = rows.sparkSession
    kinds = dict(rows.dtypes)
    order = [f"_d{i}" for i in range(len(dims))]
    current = rows
    for name, d in zip(order, dims, strict=True):
        if kinds[d] == "string":
            current = current.join(string_ranks(rows, d), F.col(d).eqNullSafe(F.col("_v"))).withColumn(name, F.col("_r")).drop("_v", "_r")
        else:
            current = current.withColumn(name, ordinal(F.col(d)))
    last = F.shiftrightunsigned(F.xxhash64(F.lit(8), F.col(key)), 2) if kinds[key] == "string" else ordinal(F.col(key))
    current = current.withColumns({"_t0": F.shiftrightunsigned(F.xxhash64(F.lit(7), F.col(key)), 2), "_t1": last, "_node": F.lit(0)})
    carried = [*rows.columns, *order, "_t0", "_t1"]
    nodes = {0: (0, shards)}  # node: its first shard and their number
    whole = None
    while any(n > 1 for _, n in nodes.values()):
        current = saved(current.select(*carried, "_node"), "kd")
        wide = current.groupBy("_node").agg(*[x for i in order for x in (F.min(i).cast("double").alias(f"lo{i}"), F.max(i).cast("double").alias(f"hi{i}"))], F.sum(weight).alias("w")).collect()
        if not wide:
            break
        whole = whole or [max(r[f"hi{i}"] - r[f"lo{i}"] for r in wide) or 1.0 for i in order]
        goals = {}
        for r in wide:
            n = nodes[r["_node"]][1]
            if n > 1:
                spread = [(r[f"hi{i}"] - r[f"lo{i}"]) / whole[k] for k, i in enumerate(order)]
                goals[r["_node"]] = (spread.index(max(spread)), r["w"] * (n // 2) / n)
        current = _split(spark, current, weight, goals, len(order))
        nodes = {child: part for v, (first, n) in nodes.items() for child, part in ((2 * v + 1, (first, n // 2)), (2 * v + 2, (first + n // 2, n - n // 2))) if n > 1} | {v: p for v, p in nodes.items() if p[1] == 1}
    leaves = literal_table(spark, {"_leaf": "int", "shard": "int"}, [(v, first) for v, (first, _) in nodes.items()])
    return current.join(F.broadcast(leaves), F.col("_node") == F.col("_leaf")).select(*rows.columns, "shard")


def _split(spark, current: DataFrame, weight: str, goals: dict[int, tuple[int, float]], n_dims: int) -> DataFrame:
    """``current`` with the children's numbers as ``_node``. What is known of the nodes travels as a table of a row for each."""
    chosen = F.array(*[F.col(f"_d{i}") for i in range(n_dims)])
    # A node's state: how many parts of its key (value, hash, id) are fixed, to which values, the range of the next part, what lies below.
    state = {v: {"fixed": [], "lo": None, "hi": None, "below": 0.0, "goal": g} for v, (_, g) in goals.items()}
    cut: dict[int, tuple] = {}
    fields = {"_v": "int", "_dim": "int", "_fixed": "int", "_a": "bigint", "_b": "bigint", "_lo": "bigint", "_hi": "bigint", "_room": "double"}
    key = {"_k0": F.element_at(chosen, F.col("_dim") + 1), "_k1": F.col("_t0"), "_k2": F.col("_t1")}
    while state:
        known = literal_table(spark, fields, [(v, goals[v][0], len(s["fixed"]), *(s["fixed"] + [None, None])[:2], s["lo"], s["hi"], s["goal"] - s["below"]) for v, s in state.items()])
        inside = current.join(F.broadcast(known), F.col("_node") == F.col("_v")).withColumns(key)
        inside = inside.where((F.col("_a").isNull() | (F.col("_k0") == F.col("_a"))) & (F.col("_b").isNull() | (F.col("_k1") == F.col("_b"))))
        inside = inside.withColumn("_p", F.element_at(F.array("_k0", "_k1", "_k2"), F.col("_fixed") + 1)).where(F.col("_lo").isNull() | F.col("_p").between(F.col("_lo"), F.col("_hi")))
        found = inside.select("_node", "_p", "_k0", "_k1", "_k2", "_room", F.col(weight).alias("_w"))
        spans = {r["_node"]: r for r in found.groupBy("_node").agg(F.min("_p").alias("lo"), F.max("_p").alias("hi"), F.count(F.lit(1)).alias("n")).collect()}
        small = [v for v, r in spans.items() if r["n"] <= SORTABLE]
        if small:  # few rows: sort them whole
            few = found.join(F.broadcast(literal_table(spark, {"_few": "int"}, [(v,) for v in small])), F.col("_node") == F.col("_few"))
            upto = Window.partitionBy("_node").orderBy("_k0", "_k1", "_k2").rowsBetween(Window.unboundedPreceding, 0)
            near = few.withColumn("_s", F.sum("_w").over(upto)).withColumn("off", F.abs(F.col("_s") - F.col("_room")))
            for r in near.groupBy("_node").agg(F.min_by(F.struct("_k0", "_k1", "_k2"), F.struct("off", "_s")).alias("k")).collect():
                cut[r["_node"]] = tuple(r["k"])
            state = {v: s for v, s in state.items() if v not in small}
        for v in [v for v in state if spans[v]["lo"] == spans[v]["hi"]]:  # all the same here: on to the next part
            if len(state[v]["fixed"]) == 2:  # the same row many times over: any of them will do
                cut[v] = (*state[v]["fixed"], spans[v]["lo"])
                del state[v]
            else:
                state[v] |= {"fixed": [*state[v]["fixed"], spans[v]["lo"]], "lo": None, "hi": None}
        wide = {v: spans[v] for v in state if state[v]["fixed"] == [] or state[v]["lo"] is not None or spans[v]["lo"] != spans[v]["hi"]}
        wide = {v: r for v, r in wide.items() if r["lo"] != r["hi"]}
        if wide:
            steps = literal_table(spark, {"_wide": "int", "_low": "bigint", "_step": "double"}, [(v, r["lo"], (r["hi"] - r["lo"]) / BUCKETS) for v, r in wide.items()])
            bucket = F.floor((F.col("_p") - F.col("_low")).cast("double") / F.col("_step"))  # parts are under 2^62: their difference is a long
            sums = found.join(F.broadcast(steps), F.col("_node") == F.col("_wide")).groupBy("_node", "_room", bucket.alias("k")).agg(F.sum("_w").alias("w"), F.min("_p").alias("lo"), F.max("_p").alias("hi"))
            upto = Window.partitionBy("_node").orderBy("k").rowsBetween(Window.unboundedPreceding, 0)
            held = sums.withColumn("upto", F.sum("w").over(upto)).where(F.col("upto") >= F.col("_room") - 0.5)
            for r in held.groupBy("_node").agg(F.min_by(F.struct("lo", "hi", "upto", "w"), "k").alias("x")).collect():
                x = r["x"]
                state[r["_node"]] |= {"lo": x["lo"], "hi": x["hi"], "below": state[r["_node"]]["below"] + x["upto"] - x["w"]}
    cuts = literal_table(spark, {"_v": "int", "_dim": "int", "_a": "bigint", "_b": "bigint", "_c": "bigint"}, [(v, goals[v][0], *k) for v, k in cut.items()])
    # nodes without a cut, the leaves, have no row there
    joined = current.join(F.broadcast(cuts), F.col("_node") == F.col("_v"), "left")
    right = F.struct(key["_k0"].alias("a"), F.col("_t0").alias("b"), F.col("_t1").alias("c")) > F.struct(F.col("_a").alias("a"), F.col("_b").alias("b"), F.col("_c").alias("c"))
    child = F.when(F.col("_v").isNull(), F.col("_node")).otherwise(2 * F.col("_node") + F.when(right, 2).otherwise(1)).cast("int")
    return joined.withColumn("_node", child).select(*current.columns)


def shard_documents(docs: DataFrame, shards: int | None = 16, target_bytes: int | None = None, dims: tuple[str, ...] = ("source", "lang", "_size")) -> DataFrame:
    """doc_id, size, text_crc32, law, shard, slot (gapless from 0 in its shard), grown_shard (null: this law moves rows)."""
    missing = [d for d in dims if d not in docs.columns and d != "_size"]
    if missing:
        raise ValueError(f"no such columns: {missing}")
    text = F.coalesce(F.col("text"), F.lit(""))
    narrow = docs.select("doc_id", *[d for d in dims if d != "_size"], (utf8_size(F.col("text")) + 1).alias("size"), F.crc32(F.encode(text, "UTF-8")).alias("text_crc32"))
    narrow = narrow.withColumn("_size", F.round(1000 * F.log2("size")).cast("long"))
    placed = saved(kd_shards(saved(narrow, "meta"), "size", list(dims), "doc_id", shards, target_bytes).select("doc_id", "size", "text_crc32", "shard"), "placed")
    out = ranked(placed, ["shard"], [F.col("doc_id"), F.col("text_crc32"), F.col("size")], "slot")
    return out.select("doc_id", "size", "text_crc32", F.lit("bytes").alias("law"), "shard", "slot", F.lit(None).cast("int").alias("grown_shard"))


def write_shards(docs: DataFrame, path: str, **options) -> None:
    """Writes the documents themselves (``document``, ``slot``), one folder ``in_shard=`` each, in slots' order within a file."""
    placed = shard_documents(docs, **options).select(F.col("doc_id").alias("_id"), F.col("text_crc32").alias("_c"), F.col("shard").alias("_shard"), F.col("slot").alias("_slot")).dropDuplicates(["_id", "_c"])
    crc = F.crc32(F.encode(F.coalesce(F.col("text"), F.lit("")), "UTF-8"))
    rows = docs.select("doc_id", crc.alias("_crc"), F.struct(*[F.col(c) for c in docs.columns]).alias("document"))
    joined = rows.join(placed, F.col("doc_id").eqNullSafe(F.col("_id")) & (F.col("_crc") == F.col("_c"))).select("document", "_shard", "_slot")
    joined.repartition("_shard", F.expr("_slot div 20000")).sortWithinPartitions("_shard", "_slot").select("document", F.col("_shard").alias("in_shard"), F.col("_slot").alias("slot")).write.partitionBy("in_shard").parquet(path)
