"""The engine's surface as queries: sources, joins, aggregates, windows, set operations, functions, SQL front end and streams."""

from __future__ import annotations

import atexit
import shutil
import tempfile
import uuid
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from fairshare.functions import queryutility, sqlfunctions
from fairshare.operators import estimators, exact
from fairshare.plans.draws import draw_coalitions
from fairshare.plans.sizes import cuts, probabilities
from fairshare.sources import coalitions, players
from fairshare.sources.players import read
from fairshare.streaming import incremental, windows

SEED, M = 11, 3000
#: Facts that a task holds where they are dealt by item.
FACTS = 250_000


def join_broadcast_nations(s: SparkSession, d: str) -> DataFrame:
    """Customers per nation; the 25 nations are sent to all tasks."""
    c = read(s, d, "customer").groupBy("c_nationkey").agg(F.count(F.lit(1)).alias("customers"))
    return c.join(F.broadcast(read(s, d, "nation")), F.col("c_nationkey") == F.col("n_nationkey")).select("n_name", "customers")


def join_shuffle_hash_orders(s: SparkSession, d: str) -> DataFrame:
    o = read(s, d, "orders").groupBy("o_custkey").agg(F.count(F.lit(1)).alias("orders"))
    c = read(s, d, "customer").select("c_custkey", "c_mktsegment").hint("shuffle_hash")
    return o.join(c, F.col("o_custkey") == F.col("c_custkey")).groupBy("c_mktsegment").agg(F.sum("orders").alias("orders"))


def join_sort_merge_parts(s: SparkSession, d: str) -> DataFrame:
    li = read(s, d, "lineitem").groupBy("l_partkey").agg(F.count(F.lit(1)).alias("lines")).hint("merge")
    p = read(s, d, "part").select("p_partkey", "p_brand")
    return li.join(p, F.col("l_partkey") == F.col("p_partkey")).groupBy("p_brand").agg(F.sum("lines").alias("lines"))


def join_range_sizes(s: SparkSession, d: str) -> DataFrame:
    """Parts by bands of the pair law's cuts: a range join with a handful of bands."""
    bands = s.createDataFrame(cuts(probabilities(8)), "k int, lo long, hi long")
    h = (F.col("p_size").cast("long") * 85_000_000).alias("h")
    return read(s, d, "part").select(h).join(F.broadcast(bands), (F.col("h") >= F.col("lo")) & (F.col("h") < F.col("hi"))).groupBy("k").agg(F.count(F.lit(1)).alias("n"))


def join_semi_active_customers(s: SparkSession, d: str) -> DataFrame:
    return read(s, d, "customer").join(read(s, d, "orders").select(F.col("o_custkey").alias("c_custkey")), "c_custkey", "left_semi").groupBy("c_nationkey").agg(F.count(F.lit(1)).alias("n"))


def join_anti_idle_customers(s: SparkSession, d: str) -> DataFrame:
    """Dummy players: customers without a single order."""
    return read(s, d, "customer").join(read(s, d, "orders").select(F.col("o_custkey").alias("c_custkey")), "c_custkey", "left_anti").select("c_custkey")


def join_full_outer_errors(s: SparkSession, d: str) -> DataFrame:
    """An estimate against exact values; a missing side counts 0."""
    game = players.vote_nations(s, d, 12)
    est = estimators.gap_plain(s, game, M, SEED).where("player_id < 9").select("player_id", F.col("phi").alias("est"))
    true = exact.by_subsets(s, game).where("player_id > 2").select("player_id", F.col("phi").alias("true"))
    return est.join(true, "player_id", "full_outer").select("player_id", F.round(F.coalesce("est", F.lit(0.0)) - F.coalesce("true", F.lit(0.0)), 9).alias("error"))


def join_asof_orders(s: SparkSession, d: str) -> DataFrame:
    """Each purchase event credits the user's last other event before it (as-of join by one ordering, no pairs)."""
    e = read(s, d, "events").select("event_id", "user_id", "ts", "event_type")
    w = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(Window.unboundedPreceding, -1)
    seen = e.withColumn("credited", F.last(F.when(F.col("event_type") != "purchase", F.col("event_type")), ignorenulls=True).over(w))
    return seen.where("event_type = 'purchase' and credited is not null").groupBy("credited").agg(F.count(F.lit(1)).alias("n"))


def join_interval_signup(s: SparkSession, d: str) -> DataFrame:
    """Events within an hour after a signup of the same user: hours as equi keys keep the join from pairing a user's whole history."""
    e = read(s, d, "events").select("event_id", "user_id", "ts", "event_type").withColumn("hour", F.floor(F.unix_micros(F.col("ts").cast("timestamp")) / 3_600_000_000))
    left = e.where("event_type = 'signup'").select(F.col("user_id").alias("u"), F.col("ts").alias("t0"), F.col("event_id").alias("id0"), F.explode(F.array("hour", F.col("hour") + 1)).alias("h"))
    right = e.where("event_type <> 'signup'")
    near = (F.col("u") == F.col("user_id")) & (F.col("h") == F.col("hour")) & (F.col("ts") >= F.col("t0")) & (F.col("ts") < F.col("t0") + F.expr("interval 1 hour"))
    return left.join(right, near).groupBy("event_type").agg(F.count(F.lit(1)).alias("n"))


def agg_functions_types(s: SparkSession, d: str) -> DataFrame:
    v = F.col("p_size").cast("double")
    return read(s, d, "part").groupBy("p_type").agg(F.count(F.lit(1)).alias("n"), F.min("p_size").alias("lo"), F.max("p_size").alias("hi"), F.round(F.avg(v), 9).alias("mean"), F.round(F.var_samp(v), 9).alias("var"), F.round(F.stddev_samp(v), 9).alias("sd"), F.countDistinct("p_brand").alias("brands"), F.sum(F.when(F.col("p_size") > 25, 1).otherwise(0)).alias("large"), F.bit_or("p_size").alias("bits"), F.bool_or(F.col("p_size") == 50).alias("any50"))


def agg_approx_types(s: SparkSession, d: str) -> DataFrame:
    return read(s, d, "part").groupBy("p_type").agg(F.approx_count_distinct("p_brand").alias("brands"), F.percentile_approx("p_size", 0.5).alias("median"))


def agg_correlation_parts(s: SparkSession, d: str) -> DataFrame:
    a, b = F.col("p_size").cast("double"), F.col("p_retailprice")
    return read(s, d, "part").groupBy("p_type").agg(F.round(F.corr(a, b), 6).alias("corr"), F.round(F.covar_samp(a, b), 4).alias("covar"), F.size(F.collect_set("p_brand")).alias("brands"))


def rollup_region_values(s: SparkSession, d: str) -> DataFrame:
    """Values add up: nations, regions, all."""
    w = players.nation_weights(s, d).join(read(s, d, "nation").select(F.col("n_nationkey").alias("player_id"), "n_regionkey"), "player_id")
    return w.rollup("n_regionkey", "player_id").agg(F.sum("weight").alias("phi"))


def cube_segments(s: SparkSession, d: str) -> DataFrame:
    return read(s, d, "customer").cube("c_mktsegment", (F.col("c_nationkey") % 5).alias("g")).agg(F.count(F.lit(1)).alias("n"))


def grouping_sets_parts(s: SparkSession, d: str) -> DataFrame:
    read(s, d, "part").createOrReplaceTempView("fs_part")
    return s.sql("SELECT p_type, p_brand, count(*) AS n FROM fs_part GROUP BY GROUPING SETS ((p_type), (p_brand), ())")


def window_ranks_nations(s: SparkSession, d: str) -> DataFrame:
    w = Window.orderBy(F.desc("weight"), "player_id")  # 25 nations
    t = Window.orderBy(F.desc("weight"))
    return players.nation_weights(s, d).select("player_id", F.row_number().over(w).alias("nth"), F.rank().over(t).alias("rank"), F.dense_rank().over(t).alias("dense"), F.ntile(4).over(w).alias("quarter"), F.round(F.percent_rank().over(t), 9).alias("share"), (F.col("weight") - F.lag("weight", 1, 0).over(w)).alias("step"), F.lead("weight").over(w).alias("next"), F.sum("weight").over(w.rowsBetween(Window.unboundedPreceding, 0)).alias("running"))


def window_range_costs(s: SparkSession, d: str) -> DataFrame:
    per = read(s, d, "part").groupBy("p_size").agg(F.count(F.lit(1)).alias("n"))
    return per.select("p_size", F.sum("n").over(Window.orderBy("p_size").rangeBetween(-5, 5)).alias("near"))


def topk_brands_per_type(s: SparkSession, d: str) -> DataFrame:
    per = read(s, d, "part").groupBy("p_type", "p_brand").agg(F.count(F.lit(1)).alias("n"))
    w = Window.partitionBy("p_type").orderBy(F.desc("n"), "p_brand")
    return per.withColumn("r", F.row_number().over(w)).where("r <= 3").select("p_type", "p_brand", "n", "r")


def set_operations_players(s: SparkSession, d: str) -> DataFrame:
    """Players of two top lists: in either, in both, in the first only."""
    w = players.nation_weights(s, d)
    a = w.orderBy(F.desc("weight"), "player_id").limit(10).select("player_id")
    b = w.where("player_id < 12").select("player_id")
    parts = (("union", a.union(b).distinct()), ("intersect", a.intersect(b)), ("except", a.exceptAll(b)))
    out = None
    for name, df in parts:
        one = df.select(F.lit(name).alias("op"), F.col("player_id").cast("long").alias("player_id"))
        out = one if out is None else out.unionByName(one)
    return out


def functions_string_docs(s: SparkSession, d: str) -> DataFrame:
    t = F.col("text")
    return read(s, d, "documents").select("doc_id", F.length(t).alias("n"), F.length(F.regexp_replace(t, "[0-9]", "")).alias("plain"), F.substring(F.md5(t), 1, 8).alias("h"), F.lower(F.substring(t, 1, 3)).alias("head"), F.concat_ws("-", "lang", "source").alias("tag"), F.length(F.translate(t, "aeiou", "")).alias("consonants"))


def functions_date_orders(s: SparkSession, d: str) -> DataFrame:
    o = read(s, d, "orders")
    return o.groupBy(F.year("o_orderdate").alias("y"), F.month("o_orderdate").alias("m")).agg(F.count(F.lit(1)).alias("n"))


def functions_bit_masks(s: SparkSession, d: str) -> DataFrame:
    """Which of eight groups of suppliers serve an order, as bits; each set that occurs, and in how many orders."""
    n = 8
    sets = read(s, d, "lineitem").groupBy("l_orderkey").agg(F.bit_or(F.expr(f"shiftleft(1L, cast(pmod(l_suppkey, {n}) AS int))")).alias("mask"))
    rows = sets.groupBy("mask").agg(F.count(F.lit(1)).alias("orders")).withColumn("k", F.bit_count("mask").cast("long"))
    return rows.select("mask", "orders", "k", F.col("mask").bitwiseAND(15).alias("low"), F.col("mask").bitwiseOR(1).alias("with0"), (F.lit((1 << n) - 1) - F.col("mask")).alias("complement"), F.shiftright("mask", 2).alias("shifted"), F.factorial(F.col("k").cast("int")).alias("f"))


def functions_array_draws(s: SparkSession, d: str) -> DataFrame:
    """Members, complement, and prefix of draws as arrays."""
    n = players.vote_nations(s, d, 12).n
    rows = draw_coalitions(s, n, 500, SEED)
    rest = F.array_except(F.sequence(F.lit(0), F.lit(n - 1)), F.col("members"))
    return rows.select("draw_id", F.size("members").alias("k"), F.aggregate("members", F.lit(0), lambda a, x: a + x).alias("s"), F.aggregate(rest, F.lit(0), lambda a, x: a + x).alias("rest"), F.exists("members", lambda x: x == 0).cast("int").alias("has0"), F.element_at(F.array_sort("members"), 1).alias("first"))


def functions_json_events(s: SparkSession, d: str) -> DataFrame:
    e = read(s, d, "events").withColumn("k", F.from_json("props", "k int")["k"])
    return e.groupBy("event_type").agg(F.sum("k").cast("long").alias("k"), F.count(F.lit(1)).alias("n"))


def functions_map_options(s: SparkSession, d: str) -> DataFrame:
    """A run's options per return flag as a map: its lines are the evaluations, its suppliers the players."""
    run = F.map_from_arrays(F.array(F.lit("m"), F.lit("players"), F.lit("seed")), F.array(F.col("lines").cast("string"), F.col("players").cast("string"), F.lit("11")))
    flags = read(s, d, "lineitem").groupBy("l_returnflag").agg(F.count(F.lit(1)).alias("lines"), F.countDistinct("l_suppkey").alias("players"))
    return flags.select("l_returnflag", F.to_json(run).alias("options"), run["m"].cast("int").alias("m"))


def windowed_additive_days(s: SparkSession, d: str) -> DataFrame:
    e = read(s, d, "events")
    return windows.additive_windows(e).select(F.date_format("start", "yyyy-MM-dd").alias("day"), F.col("player").alias("event_type"), F.round("phi", 4).alias("phi"))


def windowed_sliding_days(s: SparkSession, d: str) -> DataFrame:
    e = read(s, d, "events").where("event_type = 'click'")
    return windows.additive_windows(e, "1 day", "6 hours").select(F.date_format("start", "yyyy-MM-dd HH:mm").alias("start"), F.round("phi", 4).alias("phi"))


def windowed_ceiling_days(s: SparkSession, d: str) -> DataFrame:
    e = read(s, d, "events")
    return windows.ceiling_values(windows.peak_windows(e)).select(F.date_format("start", "yyyy-MM-dd").alias("day"), F.col("player").alias("event_type"), F.round("phi", 6).alias("phi"))


def windowed_sessions(s: SparkSession, d: str) -> DataFrame:
    e = read(s, d, "events").withColumn("ts", F.col("ts").cast("timestamp"))
    return windows.session_values(e).groupBy(F.size("owners").alias("types")).agg(F.count(F.lit(1)).alias("sessions"), F.sum("events").alias("events"))


def query_coverage_tiles(s: SparkSession, d: str) -> DataFrame:
    """Coverage of 200 coalitions of 12 suppliers in one pass over lineitem."""
    draws = draw_coalitions(s, 12, 200, SEED)
    facts = players.part_facts(s, d).where("owner < 12")
    return queryutility.coverage_of(facts, draws)


def query_sql_utility(s: SparkSession, d: str) -> DataFrame:
    """The same through the user's SQL over the view ``member``."""
    draws = draw_coalitions(s, 12, 200, SEED)
    players.part_facts(s, d).where("owner < 12").distinct().createOrReplaceTempView("fs_facts")
    return queryutility.sql_utility(s, draws, 12, "SELECT draw_id, count(DISTINCT item) AS u FROM member JOIN fs_facts ON owner = player_id GROUP BY draw_id")


def query_coverage_tiles_all(s: SparkSession, d: str) -> DataFrame:
    """Coverage of 200 coalitions of all suppliers in passes over lineitem."""
    place = _suppliers(s, d)
    facts = players.part_facts(s, d).join(place, "owner").select("item", F.col("player_id").alias("owner"))
    return queryutility.coverage_of(facts, draw_coalitions(s, place.count(), 200, SEED))


def query_sql_utility_all(s: SparkSession, d: str) -> DataFrame:
    """The same through the user's SQL. Facts are dealt by item, so that a draw's items are told apart where they lie: members come to
    them, and no pair of a draw and an item is shuffled."""
    place = _suppliers(s, d)
    n = place.count()
    lines = players.part_facts(s, d)
    tasks = max(s.sparkContext.defaultParallelism, -(-lines.count() // FACTS))
    facts = lines.join(F.broadcast(place), "owner").select("item", F.col("player_id").alias("owner")).repartition(tasks, "item").distinct().sortWithinPartitions("item")
    draws, m = draw_coalitions(s, n, 200, SEED), 200
    many = n * m > queryutility.MOST_MEMBERS  # then the text runs several times: facts are held, and draws, whose plan lists all sizes, are written once
    if many:
        facts, kept = facts.persist(), _scratch(s, "draws")
        draws.write.parquet(kept)
        draws = s.read.parquet(kept)
    facts.createOrReplaceTempView("fs_all_facts")
    out = queryutility.sql_utility(s, draws, n, "SELECT draw_id, count(DISTINCT item) AS u FROM member JOIN fs_all_facts ON owner = player_id GROUP BY draw_id")
    if many:
        facts.unpersist()
    return out


def _suppliers(s: SparkSession, d: str) -> DataFrame:
    """(owner, player_id): suppliers and their places in the order of keys."""
    keys = sorted(r[0] for r in players._collected(read(s, d, "supplier").select("s_suppkey")))
    return s.createDataFrame([(int(k), i) for i, k in enumerate(keys)], "owner long, player_id int")


def source_coalitions(s: SparkSession, d: str) -> DataFrame:
    coalitions.register(s)
    return s.read.format("coalitions").options(n=players.vote_nations(s, d, 12).n, m=2000, seed=3).load().groupBy("k").agg(F.count(F.lit(1)).alias("n"))


def sql_table_functions(s: SparkSession, d: str) -> DataFrame:
    """Exact values of two suppliers' coverage, an estimate for the weights of the part types, and the start for as many players."""
    sqlfunctions.register(s)
    types = read(s, d, "part").groupBy("p_type").agg(F.count(F.lit(1)).cast("double").alias("w"))
    types.agg(F.transform(F.array_sort(F.collect_list(F.struct("p_type", "w"))), lambda x: x["w"]).alias("w")).createOrReplaceTempView("fs_types")  # six
    masks = read(s, d, "lineitem").where("l_suppkey < 2").groupBy("l_partkey").agg(F.bit_or(F.expr("shiftleft(1, cast(l_suppkey AS int))")).alias("mask"))
    masks.agg(*[F.count(F.when(F.col("mask").bitwiseAND(x) > 0, 1)).cast("double").alias(f"u{x}") for x in (1, 2, 3)]).createOrReplaceTempView("fs_two")
    values = s.sql("SELECT 'exact' AS f, player_id, round(phi, 9) AS phi FROM fs_two, LATERAL shapley_exact(array(0D, u1, u2, u3))")
    more = s.sql("SELECT 'estimate' AS f, player_id, round(phi, 9) AS phi FROM fs_types, LATERAL shapley('gap_strat', 'additive', w, 400, 5)")
    cover = s.sql("SELECT 'cover' AS f, k AS player_id, count(*) * 1D AS phi FROM fs_types, LATERAL cover_plan(size(w), 7) GROUP BY k")
    return values.union(more).union(cover)


def sql_views(s: SparkSession, d: str) -> DataFrame:
    """The views of a run, used from SQL; the sum is the grand coalition's worth."""
    sqlfunctions.open_views(s, players.vote_nations(s, d, 12), M, SEED)
    return s.sql("SELECT count(*) AS players, round(sum(phi), 9) AS total FROM shapley_values")


def udf_utility(s: SparkSession, d: str) -> DataFrame:
    """A batched function of members against the utility's own expression."""
    game = players.vote_nations(s, d, 12)
    rows = draw_coalitions(s, 12, 500, SEED)
    value = sqlfunctions.utility_of(game)
    return rows.select("draw_id", value("members").alias("u"), game.utility.column(F.col("members")).alias("v")).groupBy((F.col("u") == F.col("v")).alias("same")).agg(F.count(F.lit(1)).alias("n"))


def _scratch(s: SparkSession, name: str) -> str:
    """A folder that all executors share; only a local session without a checkpoint folder gets a temporary one."""
    root = s.conf.get("spark.checkpoint.dir", None)
    if root or not s.sparkContext.master.startswith("local"):
        return f"{(root or s.conf.get('spark.sql.warehouse.dir')).rstrip('/')}/{name}-{uuid.uuid4().hex}"
    path = tempfile.mkdtemp(prefix=f"{name}-")
    atexit.register(shutil.rmtree, path, ignore_errors=True)
    return path


def stream_values_vote12(s: SparkSession, d: str) -> DataFrame:
    """A stream of draws; after the last the running estimate is that of all draws at once."""
    game = players.vote_nations(s, d, 12)
    base = _scratch(s, "stream")
    q = incremental.stream_values(incremental.coalition_stream(s, 12, 1500, 5, 500), game, f"{base}/values", f"{base}/check")
    try:
        q.processAllAvailable()
    finally:
        q.stop()
    return incremental.latest_values(s, f"{base}/values").select("player_id", F.round("phi", 9).alias("phi"))


def _finished(s: SparkSession, df: DataFrame, name: str, mode: str = "append") -> DataFrame:
    base = _scratch(s, name)

    def keep(batch: DataFrame, batch_id: int) -> None:
        batch.write.mode("overwrite").parquet(f"{base}/rows/batch_id={batch_id}")

    q = df.writeStream.outputMode(mode).foreachBatch(keep).option("checkpointLocation", f"{base}/check").trigger(availableNow=True).start()
    try:
        q.awaitTermination()
    finally:
        q.stop()
    return s.read.parquet(f"{base}/rows").drop("batch_id")


def _events_stream(s: SparkSession, d: str) -> DataFrame:
    schema = s.read.parquet(f"{d}/events.parquet").schema
    return s.readStream.schema(schema).parquet(f"{d}/events*.parquet")


def stream_windows_days(s: SparkSession, d: str) -> DataFrame:
    """Daily sums from the event stream with a watermark, in update mode."""
    rows = windows.additive_windows(windows.timed(_events_stream(s, d)))
    return _finished(s, rows, "days", "update").groupBy(F.col("player").alias("event_type")).agg(F.round(F.sum("phi"), 2).alias("phi"))


def stream_last_touch(s: SparkSession, d: str) -> DataFrame:
    rows = windows.last_touch(windows.timed(_events_stream(s, d), once=False))
    return _finished(s, rows, "touch", "update").select("user_id", "event_type", "touches")


def stream_interval_join(s: SparkSession, d: str) -> DataFrame:
    """Two streams of events: what a user does within an hour of signing up."""
    e = windows.timed(_events_stream(s, d), once=False)
    left = e.where("event_type = 'signup'").select(F.col("user_id").alias("l_user"), F.col("ts").alias("l_ts"))
    right = windows.timed(_events_stream(s, d), once=False).where("event_type <> 'signup'").select(F.col("user_id").alias("r_user"), F.col("ts").alias("r_ts"), "event_type")
    near = (F.col("r_ts") >= F.col("l_ts")) & (F.col("r_ts") < F.col("l_ts") + F.expr("interval 1 hour"))
    rows = _finished(s, windows.credited(left, right, near).select("event_type"), "interval")
    return rows.groupBy("event_type").agg(F.count(F.lit(1)).alias("n"))


def udaf_gram(s: SparkSession, d: str) -> DataFrame:
    """The aggregate of a vote's draws by size, folded to how often each size was drawn and won."""
    game = players.vote_nations(s, d, 12)
    evals = estimators.plain_evaluations(s, game, M, SEED)
    g = evals.groupBy("k").agg(sqlfunctions.gram_agg(12)("members", "u").alias("g"))
    diagonal = lambda p: F.aggregate(F.sequence(F.lit(0), F.lit(11)), F.lit(0.0), lambda a, i: a + F.get("g", F.lit(p * 144) + i * 13))
    return g.select("k", F.round(diagonal(0) / F.col("k"), 6).alias("draws"), F.round(diagonal(1) / F.col("k"), 6).alias("won"))


_OWN = (
    join_broadcast_nations, join_shuffle_hash_orders, join_sort_merge_parts, join_range_sizes, join_semi_active_customers, join_anti_idle_customers, join_full_outer_errors, join_asof_orders, join_interval_signup,
    agg_functions_types, agg_approx_types, agg_correlation_parts, rollup_region_values, cube_segments, grouping_sets_parts, window_ranks_nations, window_range_costs, topk_brands_per_type, set_operations_players,
    functions_string_docs, functions_date_orders, functions_bit_masks, functions_array_draws, functions_json_events, functions_map_options,
    windowed_additive_days, windowed_sliding_days, windowed_ceiling_days, windowed_sessions, query_coverage_tiles, query_sql_utility, query_coverage_tiles_all, query_sql_utility_all, source_coalitions, sql_table_functions, sql_views, udf_utility,
    stream_values_vote12, stream_windows_days, stream_last_touch, stream_interval_join, udaf_gram,
)


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {f.__name__: f for f in _OWN}


def oracle_sql() -> dict[str, str]:
    from fairshare import sqltext as q

    weights = "SELECT n_nationkey AS player_id, count(*) AS weight FROM nation JOIN customer ON c_nationkey = n_nationkey GROUP BY 1"
    bands = ", ".join(f"({k}, {lo}, {hi})" for k, lo, hi in cuts(probabilities(8)))
    draws = q.draws("vote12", 200, SEED)
    return {
        "join_broadcast_nations": "SELECT n_name, count(*) AS customers FROM customer JOIN nation ON c_nationkey = n_nationkey GROUP BY 1",
        "join_shuffle_hash_orders": "SELECT c_mktsegment, count(*) AS orders FROM orders JOIN customer ON o_custkey = c_custkey GROUP BY 1",
        "join_sort_merge_parts": "SELECT p_brand, count(*) AS lines FROM lineitem JOIN part ON l_partkey = p_partkey GROUP BY 1",
        "join_range_sizes": f"SELECT k, count(*) AS n FROM (SELECT p_size::BIGINT * 85000000 AS h FROM part) JOIN (VALUES {bands}) b(k, lo, hi) ON h >= lo AND h < hi GROUP BY k",
        "functions_map_options": """SELECT l_returnflag, '{"m":"' || count(*) || '","players":"' || count(DISTINCT l_suppkey) || '","seed":"11"}' AS options, count(*)::INTEGER AS m FROM lineitem GROUP BY 1""",
        "windowed_sessions": """WITH e AS (SELECT user_id, event_type, ts, CASE WHEN epoch_us(ts) - epoch_us(lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id)) >= 1800000000 THEN 1 ELSE 0 END AS fresh, event_id FROM events),
s AS (SELECT *, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS UNBOUNDED PRECEDING) AS session FROM e),
v AS (SELECT user_id, session, count(DISTINCT event_type) AS types, count(*) AS events FROM s GROUP BY 1, 2)
SELECT types::INTEGER AS types, count(*) AS sessions, sum(events)::BIGINT AS events FROM v GROUP BY 1""",
        "join_semi_active_customers": "SELECT c_nationkey, count(*) AS n FROM customer WHERE c_custkey IN (SELECT o_custkey FROM orders) GROUP BY 1",
        "join_anti_idle_customers": "SELECT c_custkey FROM customer WHERE c_custkey NOT IN (SELECT o_custkey FROM orders)",
        "join_full_outer_errors": f"""WITH e AS ({q.gap_plain('vote12', M, SEED).replace(', 9) AS phi', ', 15) AS phi')}), x AS ({q.exact('vote12').replace(', 9) AS phi', ', 15) AS phi')})
SELECT coalesce(a.player_id, b.player_id) AS player_id, round(coalesce(a.phi, 0) - coalesce(b.phi, 0), 9) AS error FROM (SELECT * FROM e WHERE player_id < 9) a FULL JOIN (SELECT * FROM x WHERE player_id > 2) b ON a.player_id = b.player_id""",
        "join_asof_orders": """SELECT credited, count(*) AS n FROM (SELECT event_type, last_value(CASE WHEN event_type <> 'purchase' THEN event_type END IGNORE NULLS) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) AS credited FROM events)
WHERE event_type = 'purchase' AND credited IS NOT NULL GROUP BY 1""",
        "join_interval_signup": "SELECT b.event_type, count(*) AS n FROM events a JOIN events b ON a.user_id = b.user_id AND a.event_type = 'signup' AND b.event_type <> 'signup' AND b.ts >= a.ts AND b.ts < a.ts + INTERVAL 1 HOUR GROUP BY 1",
        "agg_functions_types": "SELECT p_type, count(*) AS n, min(p_size) AS lo, max(p_size) AS hi, round(avg(p_size), 9) AS mean, round(var_samp(p_size), 9) AS var, round(stddev_samp(p_size), 9) AS sd, count(DISTINCT p_brand) AS brands, count(*) FILTER (p_size > 25) AS large, bit_or(p_size) AS bits, bool_or(p_size = 50) AS any50 FROM part GROUP BY 1",
        "agg_correlation_parts": "SELECT p_type, round(corr(p_size, p_retailprice), 6) AS corr, round(covar_samp(p_size, p_retailprice), 4) AS covar, count(DISTINCT p_brand)::INTEGER AS brands FROM part GROUP BY 1",
        "rollup_region_values": f"SELECT n_regionkey, player_id, sum(weight)::BIGINT AS phi FROM ({weights}) JOIN nation ON n_nationkey = player_id GROUP BY ROLLUP (n_regionkey, player_id)",
        "cube_segments": "SELECT c_mktsegment, g, count(*) AS n FROM (SELECT c_mktsegment, c_nationkey % 5 AS g FROM customer) GROUP BY CUBE (c_mktsegment, g)",
        "grouping_sets_parts": "SELECT p_type, p_brand, count(*) AS n FROM part GROUP BY GROUPING SETS ((p_type), (p_brand), ())",
        "window_ranks_nations": f"""SELECT player_id, row_number() OVER w AS nth, rank() OVER t AS rank, dense_rank() OVER t AS dense, ntile(4) OVER w AS quarter, round(percent_rank() OVER t, 9) AS share, weight - lag(weight, 1, 0) OVER w AS step, lead(weight) OVER w AS next, (sum(weight) OVER (ORDER BY weight DESC, player_id ROWS UNBOUNDED PRECEDING))::BIGINT AS running
FROM ({weights}) WINDOW w AS (ORDER BY weight DESC, player_id), t AS (ORDER BY weight DESC)""",
        "window_range_costs": "SELECT p_size, (sum(n) OVER (ORDER BY p_size RANGE BETWEEN 5 PRECEDING AND 5 FOLLOWING))::BIGINT AS near FROM (SELECT p_size, count(*) AS n FROM part GROUP BY 1)",
        "topk_brands_per_type": "SELECT * FROM (SELECT p_type, p_brand, n, row_number() OVER (PARTITION BY p_type ORDER BY n DESC, p_brand) AS r FROM (SELECT p_type, p_brand, count(*) AS n FROM part GROUP BY 1, 2)) WHERE r <= 3",
        "set_operations_players": f"""WITH w AS ({weights}), a AS (SELECT player_id FROM w ORDER BY weight DESC, player_id LIMIT 10), b AS (SELECT player_id FROM w WHERE player_id < 12)
SELECT 'union' AS op, player_id::BIGINT AS player_id FROM (SELECT * FROM a UNION SELECT * FROM b) UNION ALL SELECT 'intersect', player_id FROM (SELECT * FROM a INTERSECT SELECT * FROM b) UNION ALL SELECT 'except', player_id FROM (SELECT * FROM a EXCEPT ALL SELECT * FROM b)""",
        "functions_string_docs": "SELECT doc_id, length(text) AS n, length(regexp_replace(text, '[0-9]', '', 'g')) AS plain, substr(md5(text), 1, 8) AS h, lower(substr(text, 1, 3)) AS head, concat_ws('-', lang, source) AS tag, length(regexp_replace(text, '[aeiou]', '', 'g')) AS consonants FROM documents",
        "functions_date_orders": "SELECT year(o_orderdate) AS y, month(o_orderdate) AS m, count(*) AS n FROM orders GROUP BY 1, 2",
        "functions_bit_masks": "SELECT mask, count(*) AS orders, bit_count(mask)::BIGINT AS k, mask & 15 AS low, mask | 1 AS with0, 255 - mask AS complement, mask >> 2 AS shifted, factorial(bit_count(mask)::INTEGER)::BIGINT AS f FROM (SELECT bit_or(1::BIGINT << (l_suppkey % 8)) AS mask FROM lineitem GROUP BY l_orderkey) GROUP BY mask",
        "functions_array_draws": f"""{q.draws('vote12', 500, SEED)}
SELECT t AS draw_id, k, sum(id * b)::INTEGER AS s, sum(id * (1 - b))::INTEGER AS rest, max(CASE WHEN id = 0 THEN b ELSE 0 END) AS has0, min(CASE WHEN b = 1 THEN id END) AS first FROM mem GROUP BY t, k""",
        "functions_json_events": "SELECT event_type, sum((props->>'$.k')::INTEGER)::BIGINT AS k, count(*) AS n FROM events GROUP BY 1",
        "windowed_additive_days": "SELECT strftime(date_trunc('day', ts), '%Y-%m-%d') AS day, event_type, round(sum(value), 4) AS phi FROM events GROUP BY 1, 2",
        "windowed_sliding_days": """SELECT strftime(s, '%Y-%m-%d %H:%M') AS start, round(sum(value), 4) AS phi FROM (SELECT time_bucket(INTERVAL 6 HOURS, ts) - i * INTERVAL 6 HOURS AS s, value FROM events, range(4) r(i) WHERE event_type = 'click') GROUP BY 1""",
        "windowed_ceiling_days": """WITH p AS (SELECT date_trunc('day', ts) AS d, event_type, max(value) AS peak FROM events GROUP BY 1, 2),
s AS (SELECT *, (peak - coalesce(lag(peak) OVER w, 0)) / (count(*) OVER (PARTITION BY d) - row_number() OVER w + 1) AS step FROM p WINDOW w AS (PARTITION BY d ORDER BY peak, event_type))
SELECT strftime(d, '%Y-%m-%d') AS day, event_type, round(sum(step) OVER (PARTITION BY d ORDER BY peak, event_type ROWS UNBOUNDED PRECEDING), 6) AS phi FROM s""",
        "query_coverage_tiles": f"{draws} SELECT t AS draw_id, count(DISTINCT l_partkey)::DOUBLE AS u FROM mem LEFT JOIN lineitem ON l_suppkey = id AND b = 1 GROUP BY t",
        "query_sql_utility": f"{draws} SELECT t AS draw_id, count(DISTINCT l_partkey)::DOUBLE AS u FROM mem LEFT JOIN lineitem ON l_suppkey = id AND b = 1 GROUP BY t",
        "stream_interval_join": "SELECT b.event_type, count(*) AS n FROM events a JOIN events b ON a.user_id = b.user_id AND a.event_type = 'signup' AND b.event_type <> 'signup' AND b.ts >= a.ts AND b.ts < a.ts + INTERVAL 1 HOUR GROUP BY 1",
        "udaf_gram": f"{q.draws('vote12', M, SEED)} SELECT k, count(*)::DOUBLE AS draws, sum(u) AS won FROM ev GROUP BY k",
        "sql_views": "SELECT 12::BIGINT AS players, 1e0 AS total",
        "udf_utility": "SELECT true AS same, 500::BIGINT AS n",
        "stream_windows_days": "SELECT event_type, round(sum(value), 2) AS phi FROM events GROUP BY 1",
        "stream_last_touch": "SELECT user_id, arg_max(event_type, (ts, event_id)) AS event_type, count(*) AS touches FROM events GROUP BY 1",
    }
