"""Games from tables: who the players are, and what a coalition of them is worth."""

from __future__ import annotations

import numpy as np
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from fairshare.functions.utilities import Additive, Ceiling, Coverage, Learner, SessionSet, Table, Vote
from fairshare.plans.model import MOST_PLAYERS, Game


#: A prime: sums leave residues that look random.
RESIDUE = 1_000_003


def read(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def _collected(df: DataFrame) -> list:
    """Player rows, of which there may be no more than the driver takes."""
    rows = df.limit(MOST_PLAYERS + 1).collect()
    if len(rows) > MOST_PLAYERS:
        raise ValueError(f"more than {MOST_PLAYERS} players")
    return rows


def nation_weights(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(player_id, weight): nations by customers; one partial aggregation over facts."""
    per = read(spark, sf_dir, "customer").groupBy("c_nationkey").agg(F.count(F.lit(1)).alias("weight"))
    return read(spark, sf_dir, "nation").join(per, F.col("n_nationkey") == F.col("c_nationkey")).select(F.col("n_nationkey").alias("player_id"), "weight")


def vote_nations(spark: SparkSession, sf_dir: str, n: int = 12) -> Game:
    rows = sorted(_collected(nation_weights(spark, sf_dir).where(F.col("player_id") < n)), key=lambda r: r["player_id"])
    return Game(len(rows), Vote([r["weight"] for r in rows]), f"vote{n}", tuple(str(r["player_id"]) for r in rows))


def vote_all_nations(spark: SparkSession, sf_dir: str) -> Game:
    """All nations of the table, those without customers too."""
    every = read(spark, sf_dir, "nation").select(F.col("n_nationkey").alias("player_id"))
    rows = sorted(_collected(every.join(nation_weights(spark, sf_dir), "player_id", "left").select("player_id", F.coalesce("weight", F.lit(0)).alias("weight"))), key=lambda r: r["player_id"])
    return Game(len(rows), Vote([r["weight"] for r in rows]), f"vote{len(rows)}", tuple(str(r["player_id"]) for r in rows))


def vote_suppliers(spark: SparkSession, sf_dir: str, n: int = 51) -> Game:
    per = read(spark, sf_dir, "lineitem").groupBy("l_suppkey").agg(F.count(F.lit(1)).alias("weight"))
    rows = sorted(_collected(per.orderBy(F.desc("weight"), "l_suppkey").limit(n)), key=lambda r: r["l_suppkey"])
    return Game(len(rows), Vote([r["weight"] for r in rows]), f"vote_suppliers{n}", tuple(str(r["l_suppkey"]) for r in rows))


def vote_parts(spark: SparkSession, sf_dir: str, n: int = 51) -> Game:
    """Parts as voters, weighing their size (1 to 50): a game whose weights are far apart."""
    rows = sorted(_collected(part_costs(spark, sf_dir, n)), key=lambda r: r["player_id"])
    return Game(len(rows), Vote([r["cost"] for r in rows]), f"vote_parts{n}", tuple(str(r["player_id"]) for r in rows))


def part_costs(spark: SparkSession, sf_dir: str, n: int | None = None) -> DataFrame:
    parts = read(spark, sf_dir, "part")
    parts = parts if n is None else parts.where(F.col("p_partkey") < n)
    return parts.select(F.col("p_partkey").cast("int").alias("player_id"), F.col("p_size").cast("long").alias("cost"))


def airport(spark: SparkSession, sf_dir: str, n: int = 12) -> Game:
    rows = sorted(_collected(part_costs(spark, sf_dir, n)), key=lambda r: r["player_id"])
    return Game(len(rows), Ceiling([r["cost"] for r in rows]), f"air{n}", tuple(str(r["player_id"]) for r in rows))


def vote_types(spark: SparkSession, sf_dir: str) -> Game:
    rows = sorted(_collected(read(spark, sf_dir, "part").groupBy("p_type").agg(F.count(F.lit(1)).alias("weight"))), key=lambda r: r["p_type"])
    return Game(len(rows), Vote([r["weight"] for r in rows]), "types", tuple(r["p_type"] for r in rows))


def region_revenue(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(player_id, weight): regions by the value of their customers' orders, in whole cents."""
    orders = read(spark, sf_dir, "orders").select("o_custkey", F.round(F.col("o_totalprice") * 100).cast("long").alias("cents"))
    customers = read(spark, sf_dir, "customer").select("c_custkey", "c_nationkey")
    nations = read(spark, sf_dir, "nation").select("n_nationkey", "n_regionkey")
    per = orders.join(customers, orders.o_custkey == customers.c_custkey).groupBy("c_nationkey").agg(F.sum("cents").alias("cents"))
    return per.join(nations, F.col("c_nationkey") == F.col("n_nationkey")).groupBy(F.col("n_regionkey").alias("player_id")).agg(F.sum("cents").alias("weight"))


def additive_regions(spark: SparkSession, sf_dir: str) -> Game:
    rows = sorted(_collected(region_revenue(spark, sf_dir)), key=lambda r: r["player_id"])
    return Game(len(rows), Additive([r["weight"] for r in rows]), "rev_region", tuple(str(r["player_id"]) for r in rows))


def part_facts(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(item, owner): parts and the suppliers that ship them."""
    return read(spark, sf_dir, "lineitem").select(F.col("l_partkey").alias("item"), F.col("l_suppkey").alias("owner"))


def cover_parts(spark: SparkSession, sf_dir: str, n: int = 10) -> Game:
    """Coverage by the first n suppliers; items are folded by their set of owners, so at most 2^n rows leave."""
    sets = part_facts(spark, sf_dir).where(F.col("owner") < n).distinct().groupBy("item").agg(F.sort_array(F.collect_list(F.col("owner").cast("int"))).alias("owners"))  # at most n each
    folded = sets.groupBy("owners").agg(F.count(F.lit(1)).alias("value"))
    return Game(n, Coverage(n, [(float(r["value"]), tuple(r["owners"])) for r in _collected(folded)]), f"cover{n}")


def cover_all_parts(spark: SparkSession, sf_dir: str) -> Game:
    """Coverage by all suppliers of the table; parts with the same suppliers are one row."""
    keys = sorted(r[0] for r in _collected(read(spark, sf_dir, "supplier").select("s_suppkey")))
    place = {k: i for i, k in enumerate(keys)}
    sets = part_facts(spark, sf_dir).where("owner IS NOT NULL").distinct().groupBy("item").agg(F.sort_array(F.collect_list("owner")).alias("owners"))  # at most all suppliers each
    folded = sets.groupBy("owners").agg(F.count(F.lit(1)).alias("value"))
    return Game(len(keys), Coverage(len(keys), [(float(r["value"]), tuple(place[o] for o in r["owners"])) for r in _collected(folded)]), "cover_all", tuple(map(str, keys)))


def random_lines(spark: SparkSession, sf_dir: str, n: int = 6, empty: float = 0.3) -> Game:
    """A game of random worths, which all order lines decide: a bit mask's is a residue of the prices (in cents) of the orders that fall on it."""
    at = F.pmod("l_orderkey", F.lit(1 << n)).cast("int").alias("mask")
    cents = read(spark, sf_dir, "lineitem").where("l_orderkey IS NOT NULL").groupBy(at).agg(F.sum(F.round(F.col("l_extendedprice") * 100).cast("long")).alias("cents"))
    worth = [0.0] * (1 << n)
    for r in cents.select("mask", (F.pmod(F.coalesce("cents", F.lit(0)), F.lit(RESIDUE)) / F.lit(float(RESIDUE))).alias("u")).collect():  # 2^n
        worth[r["mask"]] = r["u"]
    return Game(n, Table([empty, *worth[1:]]), f"random{n}")


def user_sessions(spark: SparkSession, sf_dir: str, gap_minutes: int = 30) -> DataFrame:
    """(user_id, session, owners, value): a gap of more than ``gap_minutes`` begins a new session."""
    events = read(spark, sf_dir, "events").select("event_id", "user_id", F.col("ts").cast("timestamp").alias("ts"), "event_type", "value")
    order = Window.partitionBy("user_id").orderBy("ts", "event_id")
    fresh = F.coalesce((F.unix_micros("ts") - F.unix_micros(F.lag("ts").over(order)) > gap_minutes * 60_000_000).cast("int"), F.lit(0))
    numbered = events.withColumn("fresh", fresh).withColumn("session", F.sum("fresh").over(order.rowsBetween(Window.unboundedPreceding, 0)))
    return numbered.groupBy("user_id", "session").agg(F.sort_array(F.collect_set("event_type")).alias("owners"), F.sum("value").alias("value"))


def session_types(spark: SparkSession, sf_dir: str) -> Game:
    per = _collected(user_sessions(spark, sf_dir).groupBy("owners").agg(F.sum("value").alias("value")))
    types = sorted({t for r in per for t in r["owners"]})
    place = {t: i for i, t in enumerate(types)}
    return Game(len(types), SessionSet(len(types), [(r["value"], tuple(place[t] for t in r["owners"])) for r in per]), "sess_types", tuple(types))


#: Fixed characters whose shares tell the languages apart.
LETTERS = ("é", "è", "ñ", "ó", "ü", "ß", "ö", "ç")


def _share(pattern: str) -> Column:
    """Per mille of the text's characters, in whole numbers, so that distances are exact."""
    return F.floor(1000 * F.regexp_count("text", F.lit(pattern)) / F.greatest(F.length("text"), F.lit(1))).cast("long")


def features(docs: DataFrame) -> DataFrame:
    patterns = [" ", "[.,;:!?]", "[0-9]", "[A-Z]", "[#*$%&|<>]", *LETTERS]
    return docs.withColumn("x", F.array(*[_share(p) for p in patterns]))


def labelled(spark: SparkSession, sf_dir: str, task: str = "quality2", train: int = 60, valid: int = 20) -> DataFrame:
    """(row_id, split, x, y, rank): training and validation rows in the order of a hash of their ids."""
    docs = read(spark, sf_dir, "documents")
    if task == "quality2":
        marked = read(spark, sf_dir, "labels").select(F.col("doc_id").alias("_id"), F.col("quality").alias("y"))
        rows = docs.join(marked, F.col("doc_id") == F.col("_id"))
    else:
        rows = docs.where(F.col("lang").isin("de", "es", "fr")).withColumn("y", F.when(F.col("lang") == "de", 0).when(F.col("lang") == "es", 1).otherwise(2))
    chosen = rows.select("doc_id", "text", "y", F.md5(F.col("doc_id").cast("string")).alias("h")).orderBy("h", "doc_id").limit(train + valid)
    ranked = chosen.withColumn("rank", F.row_number().over(Window.orderBy("h", "doc_id")) - 1)  # the chosen few
    return features(ranked).select(F.col("doc_id").alias("row_id"), F.when(F.col("rank") < train, "train").otherwise("valid").alias("split"), "x", F.col("y").cast("int").alias("y"), "rank")


def task_sizes(spark: SparkSession, sf_dir: str, task: str, train: int, valid: int) -> tuple[int, int]:
    """Training and validation rows to take: those asked for, or, where the table has fewer, a quarter of its rows to validate on (a third
    in the three-class task) and the rest to train."""
    if task == "quality2":
        have = read(spark, sf_dir, "documents").select("doc_id").join(read(spark, sf_dir, "labels").select("doc_id"), "doc_id").count()
    else:
        have = read(spark, sf_dir, "documents").where(F.col("lang").isin("de", "es", "fr")).count()
    valid = min(valid, have // (4 if task == "quality2" else 3))
    return min(train, have - valid), valid


def _cut(ids: DataFrame, part: int, whole: int) -> tuple[str, int]:
    """(h, doc_id) of the first row beyond ``part`` of ``whole`` of the rows in the order of (h, doc_id), without ordering them all."""
    counts = sorted(ids.groupBy(F.substring("h", 1, 3).alias("head")).count().collect())  # at most 4096
    at = (part * sum(r["count"] for r in counts) + whole // 2) // whole
    for r in counts:
        if at < r["count"]:
            found = sorted(_collected(ids.where(F.substring("h", 1, 3) == r["head"]).select("h", "doc_id")))
            return tuple(found[at])
        at -= r["count"]
    return "g", 0  # above all hexadecimal digits: there is no such row


def all_labelled(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(row_id, split, x, y) of every labelled document: 300 of 399 in hash order are training rows, the others validation rows."""
    docs = read(spark, sf_dir, "documents")
    marked = read(spark, sf_dir, "labels").where("quality IS NOT NULL").select("doc_id", F.col("quality").cast("int").alias("y"), F.md5(F.col("doc_id").cast("string")).alias("h"))
    h, i = _cut(docs.select("doc_id").join(marked, "doc_id"), 300, 399)
    rows = docs.select("doc_id", F.coalesce("text", F.lit("")).alias("text")).join(marked, "doc_id")
    train = (F.col("h") < h) | ((F.col("h") == h) & (F.col("doc_id") < i))
    return features(rows).select(F.col("doc_id").alias("row_id"), F.when(train, "train").otherwise("valid").alias("split"), "x", "y")


def learned(spark: SparkSession, sf_dir: str, task: str = "quality2", kind: str = "ls_svm", train: int = 60, valid: int = 20, k: int = 5) -> Game:
    rows = sorted(labelled(spark, sf_dir, task, train, valid).collect(), key=lambda r: r["rank"])
    x, y, s = np.array([r["x"] for r in rows], float), np.array([r["y"] for r in rows]), np.array([r["split"] == "train" for r in rows])
    scale = np.maximum(x[s].std(0), 1.0)
    z = (x - x[s].mean(0)) / scale
    return Game(int(s.sum()), Learner(kind, z[s], y[s], z[~s], y[~s], k), f"{task}_{kind}", tuple(str(r["row_id"]) for r in rows if r["split"] == "train"))
