"""Mixing sources to target weights by capped water-filling, with seeded whole and fractional repetitions.

Each source gets its weight's part of the budget; a source above ``cap`` times its own size is clamped there, and what it leaves is
shared anew by weight until no source is above. A source then takes each document floor(target / size) times, and of one more
pass the documents that come first in a seeded order, up to the size that is still missing. The cut in that order is found from
sums over hash buckets; only the bucket with the cut is sorted.

Defined cases: null text has no words; a null source is a source of its own, last in order; a source without words takes
nothing; repeated rows count each; an empty table gives no rows; texts are counted whole, however long; further columns are left
aside by :func:`mix` and kept by :func:`mixed_documents`, whatever their names.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from fairshare.llm.common import WORD, saved

#: Sources are kept on the driver, one number each; more than this are refused.
MOST_SOURCES = 1_000_000


def water_fill(sizes: list[int], weights: list[float], budget: float, cap: float) -> list[float]:
    """Targets by weight, none above ``cap`` times its size; the sum is the budget, or all caps if they hold less."""
    targets, free, left = [0.0] * len(sizes), set(range(len(sizes))), float(budget)
    while free:
        total = sum(weights[i] for i in free)
        over = {i for i in free if total <= 0 or left * weights[i] / total >= cap * sizes[i]}
        if not over:
            for i in free:
                targets[i] = left * weights[i] / total
            return targets
        for i in over:
            targets[i] = cap * sizes[i]
        left = max(0.0, left - sum(targets[i] for i in over))
        free -= over
    return targets


def mix(docs: DataFrame, weights: tuple[float, ...] = (3, 1, 2), share: float = 1.5, cap: float = 2.0, seed: int = 17, rows_per_bucket: int = 2000, columns: tuple[str, ...] = ()) -> DataFrame:
    """doc_id, source, size, source_size, target, times, taken per document; ``weights`` repeat over the sources by code point."""
    size = F.coalesce(F.regexp_count(F.col("text"), F.lit(WORD)), F.lit(0)).cast("long")
    order = F.md5(F.concat_ws(":", F.lit(str(seed)), F.coalesce(F.col("doc_id").cast("string"), F.lit("null"))))
    narrow = saved(docs.select("doc_id", "source", size.alias("size"), order.alias("_o"), *columns), "sizes")
    per = narrow.groupBy("source").agg(F.sum("size").alias("n"), F.count(F.lit(1)).alias("rows"))
    found = per.limit(MOST_SOURCES + 1).collect()
    if len(found) > MOST_SOURCES:
        raise ValueError(f"more than {MOST_SOURCES} sources")
    found.sort(key=lambda r: (r["source"] is None, (r["source"] or "").encode()))
    targets = water_fill([r["n"] for r in found], [weights[i % len(weights)] for i in range(len(found))], share * sum(r["n"] for r in found), cap)
    rows = max((r["rows"] for r in found), default=0)
    digits = 0
    while rows > rows_per_bucket * 16**digits:
        digits += 1
    schema = "_source string, source_size bigint, target double, _whole bigint, _part double"
    plan = docs.sparkSession.createDataFrame([(r["source"], r["n"], t, w := int(t // r["n"]) if r["n"] else 0, t - w * r["n"]) for r, t in zip(found, targets, strict=True)], schema)
    bucket = F.substring("_o", 1, digits) if digits else F.lit("")
    dealt = narrow.withColumn("_b", bucket)
    upto = Window.partitionBy("_s").orderBy("_k").rowsBetween(Window.unboundedPreceding, 0)
    cuts = dealt.groupBy(F.col("source").alias("_s"), F.col("_b").alias("_k")).agg(F.sum("size").alias("_in")).withColumn("_upto", F.sum("_in").over(upto))
    cuts = cuts.join(plan, F.col("_s").eqNullSafe(F.col("_source"))).withColumn("_room", F.col("_part") - (F.col("_upto") - F.col("_in"))).withColumn("_full", F.col("_upto") <= F.col("_part"))
    joined = dealt.join(cuts, F.col("source").eqNullSafe(F.col("_s")) & (F.col("_b") == F.col("_k")))
    row = Window.partitionBy("source", "_b").orderBy("_o", "doc_id", "size").rowsBetween(Window.unboundedPreceding, 0)
    here = F.sum("size").over(row)
    once_more = F.col("_full") | (F.abs(F.col("_at") - F.col("_room")) <= F.abs(F.col("_at") - F.col("size") - F.col("_room"))) & (F.col("_room") > 0) & (F.col("_at") - F.col("size") < F.col("_room"))
    out = joined.withColumn("_at", here).withColumn("times", (F.col("_whole") + F.when(once_more & (F.col("size") > 0) & (F.col("_part") > 0), 1).otherwise(0)).cast("long"))
    return out.select("doc_id", "source", "size", "source_size", "target", "times", (F.col("times") * F.col("size")).alias("taken"), *columns)


def mixed_documents(docs: DataFrame, **options) -> DataFrame:
    """The mixed corpus: each document as often as the mix takes it; documents that it does not take go."""
    # the documents travel as one struct: no column of theirs can clash with those below
    keyed = docs.select("doc_id", "text", "source", F.xxhash64(F.coalesce("text", F.lit("")), F.coalesce("source", F.lit(""))).alias("_h"), F.struct(*[F.col(f"`{c}`") for c in docs.columns]).alias("_doc"))
    taken = mix(keyed, columns=("_h",), **options).where("times > 0").groupBy(F.col("doc_id").alias("_id"), F.col("_h").alias("_hh"), F.col("source").alias("_src")).agg(F.max("times").alias("_times"))
    joined = keyed.join(taken, F.col("doc_id").eqNullSafe(F.col("_id")) & (F.col("_h") == F.col("_hh")) & F.col("source").eqNullSafe(F.col("_src")))
    return joined.select("_doc", F.explode(F.sequence(F.lit(1).cast("long"), F.col("_times")))).select(*[F.col("_doc").getField(c).alias(c) for c in docs.columns])
