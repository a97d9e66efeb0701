"""Quality rules whose cutoffs are chosen from labelled documents so that few good ones are lost.

Statistics and verdicts are DataFrame expressions. A rule rejects a document when ``scale * value > cutoff * base``, in whole
numbers. For each stratum and rule the cutoffs are tried from the most lenient to the strictest; a cutoff is accepted while
the exact binomial test says that the share of good documents it rejects is below the risk allowed, and the first refusal ends
the sequence, so that no correction is needed within a rule. Between rules and strata the error level is divided (Bonferroni).

Defined cases: null or empty text has no words and fails the base rules; a null stratum is a stratum of its own; a stratum
without labels keeps whatever passes the base rules; repeated rows are judged alike; labels of unknown documents are unused;
a document labelled more than once counts by its lowest label; texts are read whole, however long;
further columns are carried through.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from fairshare.llm.common import WORD_BREAK, saved, words


@dataclass(frozen=True)
class Rule:
    """Rejects where ``scale * value > cutoff * base``; cutoffs from lenient to strict."""

    name: str
    value: str
    base: str
    scale: int
    cutoffs: tuple[int, ...]


RULES = (
    Rule("symbols", "n_symbols", "word_chars", 1000, tuple(range(400, 0, -10))),
    Rule("repeats", "n_repeat_words", "n_words", 100, tuple(range(50, 0, -2))),
    Rule("dup_lines", "n_dup_lines", "n_lines", 100, tuple(range(90, 0, -3))),
    Rule("long_words", "word_chars", "n_words", 10, tuple(range(300, 50, -5))),
)

STATS = ("n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words")


def text_stats(docs: DataFrame, text: str = "text") -> DataFrame:
    """Adds the statistics of the whole text: n_words, word_chars, n_symbols, n_lines, n_dup_lines, n_repeat_words (all long).

    Words that lie in a repeated window of three are found inside the row: the windows' 64-bit hashes are sorted with their
    positions, equal neighbours give the positions, and gaps between those give the words covered.
    """
    t = F.coalesce(F.col(text), F.lit(""))
    first = docs.withColumns({"_w": words(F.col(text)), "_l": F.filter(F.split(t, "\n"), lambda x: F.length(F.regexp_replace(x, WORD_BREAK, "")) > 0)})
    hashed = first.withColumn(
        "_h",
        F.when(F.size("_w") > 3, F.sort_array(F.slice(F.transform("_w", lambda w, i: F.struct(F.xxhash64(w, F.get("_w", i + 1), F.get("_w", i + 2)).alias("h"), i.alias("i"))), 1, F.size("_w") - 2))),
    )
    again = hashed.withColumn("_i", F.sort_array(F.transform(F.filter("_h", lambda x, k: (F.get("_h", k - 1)["h"] == x["h"]) | F.coalesce(F.get("_h", k + 1)["h"] == x["h"], F.lit(False))), lambda x: x["i"])))
    covered = F.aggregate(F.transform("_i", lambda x, k: F.when(k == 0, 3).otherwise(F.least(F.lit(3), x - F.get("_i", k - 1)))), F.lit(0), lambda a, b: a + b)
    return again.withColumns(
        {
            "n_words": F.size("_w").cast("long"),
            "word_chars": F.length(F.array_join("_w", "")).cast("long"),
            "n_symbols": (F.length(t) - F.length(F.regexp_replace(t, "[#*$%&|<>]", ""))).cast("long"),
            "n_lines": F.size("_l").cast("long"),
            "n_dup_lines": (F.size("_l") - F.size(F.array_distinct("_l"))).cast("long"),
            "n_repeat_words": F.coalesce(covered, F.lit(0)).cast("long"),
        }
    ).drop("_w", "_l", "_h", "_i")


def base_failed() -> Column:
    return (F.col("n_words") < 50) | (100 * F.col("n_repeat_words") > 50 * F.col("n_words"))


def binomial_tail(n: Column, k: Column, p: float) -> Column:
    """Probability of at most ``k`` of ``n`` at rate ``p``, summed in logarithms; 1 where ``k`` is at least ``n * p``."""
    odds = F.lit(p / (1 - p))
    start = n * F.log1p(F.lit(-p))
    state = F.struct(start.alias("term"), start.alias("total"))

    def step(acc: Column, j: Column) -> Column:
        term = acc["term"] + F.log((n - j + 1) / j * odds)
        high = F.greatest(term, acc["total"])
        return F.struct(term.alias("term"), (high + F.log(F.exp(term - high) + F.exp(acc["total"] - high))).alias("total"))

    summed = F.aggregate(F.when(k >= 1, F.sequence(F.lit(1).cast("long"), k)).otherwise(F.array().cast("array<bigint>")), state, step, lambda acc: F.least(F.exp(acc["total"]), F.lit(1.0)))
    return F.when(k >= n * p, F.lit(1.0)).otherwise(summed)


def choose_cutoffs(labelled: DataFrame, stratum: str, good: str, rules: tuple[Rule, ...] = RULES, risk: float = 0.02, error: float = 0.05) -> DataFrame:
    """Per stratum the cutoff of every rule: columns ``stratum``, ``cut_<rule>`` (null: the rule rejects nothing there).

    ``labelled`` has the statistics and a boolean ``good``. ``risk`` is the most that good documents may lose in a stratum by all
    rules together, with probability 1 - ``error`` over all strata; each rule gets an equal part of both. Within what is allowed
    a rule's cutoff lies half way between the strictest and the most lenient that catches as many of the bad documents that earlier
    rules left; a rule that catches none of them rejects nothing.
    """
    each = risk / len(rules)
    held = saved(labelled.select(F.col(stratum).alias("stratum"), F.col(good).alias("good"), *dict.fromkeys([c for r in rules for c in (r.value, r.base)])), "holdout")
    strata = held.where("good").select("stratum").distinct()
    n_strata = max(1, strata.count())
    cuts, rest = strata, held
    for r in rules:
        found = saved(_cutoff(rest, r, each, error / (len(rules) * n_strata)), "cutoff")
        named = found.select(F.col("stratum").alias("_s"), F.col("cut").alias(f"cut_{r.name}"))
        cuts = cuts.join(named, F.col("stratum").eqNullSafe(F.col("_s")), "left").drop("_s")
        caught = F.coalesce(r.scale * F.col(r.value) > F.col(f"cut_{r.name}") * F.col(r.base), F.lit(False))
        rest = rest.join(named, F.col("stratum").eqNullSafe(F.col("_s")), "left").where(F.col("good") | ~caught).drop("_s", f"cut_{r.name}")
    return saved(cuts, "cuts")


def _cutoff(rows: DataFrame, rule: Rule, risk: float, error: float) -> DataFrame:
    """(stratum, cut) of one rule; ``rows`` has all good documents and the bad ones that are left."""
    most = len(rule.cutoffs)
    first = F.lit(most)  # the place of the first cutoff that rejects the row
    for k in range(most - 1, -1, -1):
        first = F.when(rule.scale * F.col(rule.value) > rule.cutoffs[k] * F.col(rule.base), F.lit(k)).otherwise(first)
    counts = rows.groupBy("stratum", first.alias("at")).agg(F.sum(F.col("good").cast("long")).alias("g"), F.sum((~F.col("good")).cast("long")).alias("b"))
    by = counts.groupBy("stratum").agg(F.sum("g").alias("n_good"), F.map_from_entries(F.collect_list(F.struct("at", F.struct("g", "b")))).alias("by_step"))  # an entry per cutoff at most
    grid = by.select("stratum", "n_good", "by_step", F.posexplode(F.array(*[F.lit(c) for c in rule.cutoffs])).alias("at", "cutoff"))
    upto = F.map_values(F.map_filter("by_step", lambda k, v: k <= F.col("at")))
    total = lambda name: F.aggregate(upto, F.lit(0).cast("long"), lambda a, v: a + v[name])
    tested = grid.select("stratum", "at", "cutoff", "n_good", total("g").alias("lost"), total("b").alias("caught"))
    tested = tested.withColumn("ok", (F.col("n_good") > 0) & (binomial_tail(F.col("n_good"), F.col("lost"), risk) <= error))
    run = Window.partitionBy("stratum").orderBy("at").rowsBetween(Window.unboundedPreceding, 0)
    allowed = tested.withColumn("still", F.min("ok").over(run)).where("still").groupBy("stratum").agg(F.max("at").alias("strictest"), F.max("caught").alias("top"), F.min(F.struct((-F.col("caught")).alias("c"), "at")).alias("x"))
    return allowed.where("top > 0").select("stratum", F.get(F.array(*[F.lit(c) for c in rule.cutoffs]), F.floor((F.col("strictest") + F.col("x.at")) / 2).cast("int")).alias("cut"))


def judge(docs: DataFrame, labels: DataFrame, stratum: str = "lang", rules: tuple[Rule, ...] = RULES, risk: float = 0.02, error: float = 0.05, stats: DataFrame | None = None) -> DataFrame:
    """``docs`` with the statistics, ``base_failed`` and ``kept``; ``labels`` has doc_id and quality (1: good)."""
    measured = (text_stats(docs) if stats is None else stats).withColumn("base_failed", base_failed())
    marked = labels.where(F.col("doc_id").isNotNull() & F.col("quality").isNotNull()).groupBy(F.col("doc_id").alias("_id")).agg(F.min("quality").alias("_q"))
    keys = [c for c in {stratum, *[r.value for r in rules], *[r.base for r in rules]}]
    holdout = measured.where(~F.col("base_failed")).select("doc_id", *keys).join(marked, F.col("doc_id") == F.col("_id")).select(*keys, (F.col("_q") == 1).alias("_good"))
    cuts = choose_cutoffs(holdout, stratum, "_good", rules, risk, error)
    cuts = cuts.select(F.col("stratum").alias("_stratum"), *[f"cut_{r.name}" for r in rules])
    failed = F.lit(False)
    for r in rules:
        failed = failed | F.coalesce(r.scale * F.col(r.value) > F.col(f"cut_{r.name}") * F.col(r.base), F.lit(False))
    return measured.join(cuts, F.col(stratum).eqNullSafe(F.col("_stratum")), "left").withColumn("kept", ~F.col("base_failed") & ~failed).drop("_stratum", *[f"cut_{r.name}" for r in rules])


def quality_verdicts(docs: DataFrame, labels: DataFrame, **options) -> DataFrame:
    """The verdicts per document: doc_id, the statistics, base_failed, kept. The statistics are computed once and written."""
    stratum = options.get("stratum", "lang")
    narrow = saved(text_stats(docs.select("doc_id", stratum, "text")).drop("text"), "stats")
    return judge(docs, labels, stats=narrow, **options)


def kept_documents(docs: DataFrame, labels: DataFrame, stratum: str = "lang", **options) -> DataFrame:
    """The documents that the rules keep, with all their columns. Texts are measured once and written with their statistics."""
    row = docs.select(F.struct(*[F.col(c) for c in docs.columns]).alias("_row"))
    measured = saved(text_stats(row, "_row.text"), "measured").withColumns({"doc_id": F.col("_row.doc_id"), stratum: F.col(f"_row.{stratum}")})
    return judge(docs, labels, stratum, stats=measured, **options).where("kept").select("_row.*")
