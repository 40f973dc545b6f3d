"""Mixing sources to target weights by subset-sum budget fitting.

Every source gets a share of all words by weight, stopped at a multiple of its
own size; the excess goes to the others by weight. A source's budget is met by
whole passes over it, then by a subset of its documents whose lengths add up
to the rest: documents are counted by exact length, each length gives its
proportional share, parts of documents are carried on to shorter lengths, and
a bounded knapsack over the lengths left fits what remains, which is less than
the longest document, whatever the budget. Which documents of a length are
taken is decided by a seeded hash.

Defined cases: a null or empty text has size 0 and is never taken; a null
source is a source of its own and comes last; repeated rows are taken one by
one; rows of one id are told apart by source and text; an empty table gives an
empty result; a source without words has target 0; only ``doc_id, source,
text`` are read; a very long text is one long document, and the knapsack's
bit set has a bit for each word of the longest.
"""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from progression.functions.shipping import ship
from progression.llm.shared import WORD_CLASS, light, materialise, table

WEIGHTS = (1.0, 2.0, 3.0)
MOST_REPEATS = 3
SEED = 20240229
#: Hash ranges into which the documents of one length are cut, so that no ranking needs them all in one task.
RANGES = 1024
#: Copies of one row that are made at a time.
COPY_RUN = 1024


def sizes(docs: DataFrame) -> DataFrame:
    """``doc_id, source, print, size, _row``: words and a hash of every whole text, written once."""
    words = F.regexp_count(F.coalesce(F.col("text"), F.lit("")), F.lit(WORD_CLASS)).cast("long")
    return materialise(docs.select(F.col("doc_id"), F.col("source"), F.xxhash64(F.col("text").cast("string")).alias("print"), words.alias("size"), F.monotonically_increasing_id().alias("_row")), "sizes")


def targets(sized: DataFrame, weights: tuple[float, ...] = WEIGHTS, most: int = MOST_REPEATS) -> DataFrame:
    """``source, source_size, target``: the shares, after all excess over ``most`` times a source's size is reshared.

    Resharing ends where every source has the lesser of its stop and a common
    level times its weight; with sources ordered by stop over weight, the level
    is a running expression over the small table of sources.
    """
    by_source = sized.groupBy("source").agg(F.sum("size").alias("source_size"))
    place = (F.row_number().over(Window.orderBy(F.col("source").asc_nulls_last())) - 1) % len(weights)
    weight = F.element_at(F.array(*map(F.lit, weights)), (place + 1).cast("int"))
    rows = by_source.withColumn("w", weight).withColumn("stop", (F.col("source_size") * most).cast("double"))
    by_stop = Window.orderBy(F.col("stop") / F.col("w"), F.col("source").asc_nulls_last())
    everything = Window.partitionBy()
    stopped = F.coalesce(F.sum("stop").over(by_stop.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0.0))
    open_weight = F.sum("w").over(by_stop.rowsBetween(0, Window.unboundedFollowing))
    rows = rows.withColumn("level", (F.sum("source_size").over(everything) - stopped) / open_weight)
    # Levels rise while sources are being stopped and fall once open ones are taken out too: the highest is the common one.
    rows = rows.withColumn("level", F.max("level").over(everything))
    return rows.select("source", "source_size", F.least("stop", F.col("level") * F.col("w")).alias("target"))


def fit_subset(counts: dict[int, int], budget: int) -> dict[int, int]:
    """How many documents of each length to take so that their lengths add up to ``budget``, or just below it.

    ``counts`` has the number of documents by length; lengths are positive.
    """
    total = sum(n * c for n, c in counts.items())
    if budget >= total:
        return dict(counts)
    taken = {n: c * budget // total for n, c in counts.items()}
    # Parts of documents are carried on to shorter lengths until they make one: never over the budget, short of it by less than the longest length.
    part = 0
    for n in sorted(counts, reverse=True):
        part += counts[n] * budget % total
        if part >= total:
            part -= total
            taken[n] += 1
    left = {n: c - taken[n] for n, c in counts.items()}
    rest = budget - sum(n * k for n, k in taken.items())
    pieces = []
    for n in sorted((n for n in left if n <= rest and left[n]), reverse=True):
        c, step = min(left[n], rest // n), 1
        while c > 0:
            pieces.append((n, min(step, c)))
            c, step = c - step, step * 2
    reach, steps, mask = 1, [], (1 << (rest + 1)) - 1
    for n, k in pieces:
        more = reach | reach << n * k & mask
        if more == reach:
            continue
        steps.append((n, k, reach))
        reach = more
        if reach >> rest & 1:
            break
    at = reach.bit_length() - 1
    for n, k, before in reversed(steps):
        if not before >> at & 1:
            at -= n * k
            taken[n] += k
    return taken


def mix(docs: DataFrame, weights: tuple[float, ...] = WEIGHTS, most: int = MOST_REPEATS, seed: int = SEED) -> DataFrame:
    """``doc_id, source, print, size, source_size, target, copies, taken`` for every document."""
    sized = sizes(docs)
    goal = targets(sized, weights, most)
    counted = sized.groupBy("source", "size").agg(F.count("*").alias("n"))
    g = goal.select(F.col("source").alias("_source"), "source_size", "target")
    counted = counted.join(g, F.col("source").eqNullSafe(F.col("_source"))).drop("_source")

    def plan(pdf: pd.DataFrame) -> pd.DataFrame:
        whole, goal_words = int(pdf.source_size.iloc[0]), round(pdf.target.iloc[0])
        passes = min(goal_words // whole, most) if whole else 0
        rest = min(goal_words - passes * whole, whole) if passes < most else 0
        lengths = {int(s): int(n) for s, n in zip(pdf["size"], pdf.n, strict=True) if s > 0}
        extra = fit_subset(lengths, rest) if rest else {}
        return pd.DataFrame({"source": pdf.source, "size": pdf["size"], "source_size": pdf.source_size, "target": pdf.target, "passes": passes, "extra": [extra.get(int(s), 0) for s in pdf["size"]]})

    ship(docs.sparkSession)
    planned = counted.groupBy("source").applyInPandas(plan, "source string, size long, source_size long, target double, passes long, extra long")
    ranked = sized.withColumn("_hash", F.xxhash64(F.lit(seed), "doc_id", "source", "size", "print")).withColumn("_range", F.pmod(F.shiftrightunsigned("_hash", 16), F.lit(RANGES)).cast("int"))
    ranges = ranked.groupBy("source", "size", "_range").agg(F.count("*").alias("_n"))
    p = planned.withColumnsRenamed({"source": "_source", "size": "_size"})
    running = Window.partitionBy("source", "size").orderBy("_range").rowsBetween(Window.unboundedPreceding, -1)
    quota = ranges.join(p, F.col("source").eqNullSafe(F.col("_source")) & (F.col("size") == F.col("_size")))
    quota = quota.withColumn("_need", F.greatest(F.lit(0), F.least(F.col("_n"), F.col("extra") - F.coalesce(F.sum("_n").over(running), F.lit(0)))))
    quota = quota.select("_source", "_size", F.col("_range").alias("_r"), "source_size", "target", "passes", "_need")
    same = F.col("source").eqNullSafe(F.col("_source")) & (F.col("size") == F.col("_size")) & (F.col("_range") == F.col("_r"))
    placed = F.row_number().over(Window.partitionBy("source", "size", "_range").orderBy("_hash", "doc_id", "print", "_row"))
    out = ranked.withColumn("_place", placed).join(quota, same)
    copies = F.when(F.col("size") > 0, F.col("passes") + (F.col("_place") <= F.col("_need")).cast("long")).otherwise(F.lit(0).cast("long"))
    return out.select("doc_id", "source", "print", "size", "source_size", "target", copies.alias("copies"), (copies * F.col("size")).alias("taken"))


def apply_mix(docs: DataFrame, **options) -> DataFrame:
    """``docs`` with every row repeated as often as the mix takes it.

    Rows that agree in id, source and text are one here, repeated as often as
    the mix takes them together.
    """
    marks = lambda source, text: F.xxhash64(source, F.lit("|"), text)
    plan = mix(docs, **options).groupBy(F.col("doc_id").cast("long").alias("_id"), marks(F.col("source"), F.col("print")).alias("_print")).agg(F.sum("copies").alias("_copies"), F.count("*").alias("_rows"))
    plan = materialise(plan.where("_copies > 0"), "mixed")
    mark = marks(docs["source"], F.xxhash64(docs["text"].cast("string")))
    known = lambda side: (mark == side["_print"]) & docs["doc_id"].cast("long").eqNullSafe(side["_id"])
    single, several = plan.where("_rows = 1"), plan.where("_rows > 1")
    names = [f"c{k}" for k in range(len(docs.columns))]
    wide = lambda side: docs.join(side, known(side)).select(*[docs[c].alias(n) for c, n in zip(docs.columns, names, strict=True)], side["_print"], side["_copies"])
    rows = wide(light(single))
    if not several.isEmpty():
        of = {c: n for c, n in zip(docs.columns, names, strict=True)}
        rows = rows.unionByName(wide(several).dropDuplicates([of["doc_id"], "_print"]))
    runs = rows.withColumn("_run", F.explode(F.sequence(F.lit(0).cast("long"), F.floor((F.col("_copies") - 1) / COPY_RUN))))
    made = runs.withColumn("_copy", F.explode(F.sequence(F.lit(1).cast("long"), F.least(F.lit(COPY_RUN).cast("long"), F.col("_copies") - F.col("_run") * COPY_RUN))))
    return made.select(*[F.col(n).alias(c) for n, c in zip(names, docs.columns, strict=True)])


def op7_budget_mix(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The mix of all documents."""
    return mix(table(spark, sf_dir, "documents")).select("doc_id", "size", "source_size", "target", "taken", "source", "copies")


QUERIES = {"op7_budget_mix": op7_budget_mix}
ORACLES: dict = {}
