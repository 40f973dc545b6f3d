"""Quality rules as a bitmask ledger (DataFrame functions only).

Each rule is evaluated once for each document; its outcome becomes one bit of
``failed_bits`` beside the measurements. Policies are versioned bit masks over
that ledger, so a policy change or an ablation never touches the texts again.

Defined cases: a null or empty text has no words and fails the length rule;
repeated rows are judged one by one; an empty table gives an empty ledger;
input columns with the names of measurements are replaced by them; a very long
text takes arrays of its words' hashes, about 30 bytes a word.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from progression.llm.shared import BLANK_CLASS, let, table, unused

MEASURES = ("n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "n_lines")
SYMBOLS = "[#*$%&|<>]"


def _repeated(words: Column) -> Column:
    """Words inside three-word windows that occur twice or more in the array, all occurrences included.

    Windows are hashed, paired with their places and sorted, so that equal ones
    are neighbours; the places of those are then swept once.
    """

    def count(hashed: Column) -> Column:
        windows = F.transform(
            F.slice(hashed, 1, F.greatest(F.size(hashed) - 2, F.lit(0))),
            lambda x, i: F.xxhash64(x, F.get(hashed, i + 1), F.get(hashed, i + 2)),
        )

        def sweep(win: Column) -> Column:
            placed = F.sort_array(F.transform(win, lambda h, i: F.struct(h.alias("h"), i.alias("p"))))
            twins = let(
                placed,
                lambda s: F.sort_array(
                    F.transform(
                        F.filter(
                            s,
                            lambda e, i: (e["h"] == F.get(s, i + 1)["h"]) | (e["h"] == F.get(s, F.greatest(i - 1, F.lit(0)))["h"]) & (i > 0),
                        ),
                        lambda e: e["p"],
                    )
                ),
            )
            swept = F.aggregate(
                twins,
                F.struct(F.lit(0).alias("n"), F.lit(-3).alias("last")),
                lambda acc, p: F.struct((acc["n"] + F.least(F.lit(3), p - acc["last"])).alias("n"), p.alias("last")),
            )["n"]
            return F.when(F.size(F.array_distinct(win)) == F.size(win), 0).otherwise(swept)

        return let(windows, sweep)

    return let(F.transform(words, lambda w: F.xxhash64(w)), count)


def measure(docs: DataFrame, text: str = "text") -> DataFrame:
    """Add the measurements of every whole text; one pass, no shuffle."""
    body = F.coalesce(F.col(text), F.lit(""))
    lines = F.filter(F.split(body, "\n"), lambda x: x.rlike("[^ \\x09-\\x0D]"))
    taken = let(
        F.array_remove(F.split(body, BLANK_CLASS), ""),
        lambda w: F.struct(
            F.size(w).cast("long").alias("n_words"),
            F.length(F.array_join(w, "")).cast("long").alias("word_chars"),
            _repeated(w).cast("long").alias("n_repeat_words"),
        ),
    )
    lined = let(lines, lambda v: F.struct(F.size(v).cast("long").alias("n_lines"), (F.size(v) - F.size(F.array_distinct(v))).cast("long").alias("n_dup_lines")))
    by_words, by_lines = unused("_taken", docs), unused("_lined", docs)
    out = docs.withColumns({by_words: taken, by_lines: lined, "n_symbols": F.regexp_count(body, F.lit(SYMBOLS)).cast("long")})
    return out.withColumns({c: F.col(by_words)[c] for c in ("n_words", "word_chars", "n_repeat_words")} | {c: F.col(by_lines)[c] for c in ("n_lines", "n_dup_lines")}).drop(by_words, by_lines)


@dataclass(frozen=True)
class Rule:
    """A named bit and the condition under which a document fails."""

    name: str
    bit: int
    fails: str


RULES = (
    Rule("too_short", 0, "n_words < 50"),
    Rule("repeats_itself", 1, "100 * n_repeat_words > 50 * n_words"),
    Rule("symbol_heavy", 2, "2 * n_symbols > 3 * n_words"),
    Rule("odd_word_length", 3, "word_chars < 2 * n_words OR word_chars > 25 * n_words"),
    Rule("copied_lines", 4, "n_lines >= 10 AND 10 * n_dup_lines > 7 * n_lines"),
)
#: Versioned policies: rules whose failure rejects a document.
POLICIES = {1: ("too_short", "repeats_itself"), 2: ("too_short", "repeats_itself", "symbol_heavy", "odd_word_length", "copied_lines")}


def mask_of(policy: int) -> int:
    """The bits of a policy."""
    return sum(1 << r.bit for r in RULES if r.name in POLICIES[policy])


def ledger(docs: DataFrame, text: str = "text") -> DataFrame:
    """``docs`` with all measurements and ``failed_bits``, each rule evaluated once."""
    bits = sum((F.when(F.expr(r.fails), F.lit(1 << r.bit)).otherwise(F.lit(0)) for r in RULES), F.lit(0))
    return measure(docs, text).withColumn("failed_bits", bits.cast("long"))


def judge(found: DataFrame, policy: int = 2) -> DataFrame:
    """Apply a policy version to a ledger: ``kept``."""
    return found.withColumn("kept", F.col("failed_bits").bitwiseAND(F.lit(mask_of(policy))) == 0)


def ablate(found: DataFrame, policy: int = 2) -> DataFrame:
    """For each rule of a policy: documents that fail it, that fail it alone, and that survive without it.

    Works on the at most 2**rules distinct bit patterns after one partial aggregation.
    """
    mask = mask_of(policy)
    by_bits = found.groupBy(F.col("failed_bits").bitwiseAND(F.lit(mask)).alias("bits")).agg(F.count("*").alias("n"))
    rules = found.sparkSession.createDataFrame([(r.name, 1 << r.bit) for r in RULES if mask >> r.bit & 1], "rule string, bit long")
    hit = F.col("bits").bitwiseAND(F.col("bit")) != 0
    alone = F.col("bits") == F.col("bit")
    zero = F.lit(0).cast("long")
    return by_bits.join(F.broadcast(rules)).groupBy("rule").agg(
        F.sum(F.when(hit, F.col("n")).otherwise(zero)).alias("n_failed"),
        F.sum(F.when(alone, F.col("n")).otherwise(zero)).alias("n_alone"),
        F.sum(F.when((F.col("bits") == 0) | alone, F.col("n")).otherwise(zero)).alias("n_kept_without"),
    )


def op9_quality_ledger(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The ledger of all documents under the newest policy."""
    found = judge(ledger(table(spark, sf_dir, "documents").select("doc_id", "text")))
    base = F.col("failed_bits").bitwiseAND(F.lit(mask_of(1))) != 0
    return found.select("doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", base.alias("base_failed"), "kept", "n_lines", "failed_bits")


def ledger_sql(docs: str = "documents") -> str:
    """The same ledger in DuckDB SQL, over relation ``docs``."""
    bits = " + ".join(f"CASE WHEN {r.fails} THEN {1 << r.bit} ELSE 0 END" for r in RULES)
    return f"""
WITH d AS (SELECT row_number() OVER () AS rid, doc_id, coalesce(text, '') AS t FROM {docs}),
w AS (SELECT rid, [x FOR x IN string_split_regex(t, '[\\x20\\x09-\\x0D]+') IF x <> ''] AS ws,
             [x FOR x IN string_split(t, chr(10)) IF regexp_matches(x, '[^\\x20\\x09-\\x0D]')] AS ls, t, doc_id FROM d),
p AS (SELECT rid, unnest(ws) AS word, generate_subscripts(ws, 1) AS i FROM w),
g AS (SELECT rid, i, [word, lead(word, 1) OVER o, lead(word, 2) OVER o] AS win, lead(word, 2) OVER o IS NOT NULL AS whole
      FROM p WINDOW o AS (PARTITION BY rid ORDER BY i)),
k AS (SELECT rid, i, whole AND count(*) OVER (PARTITION BY rid, win) > 1 AS twice FROM g),
c AS (SELECT rid, twice OR coalesce(lag(twice, 1) OVER o, false) OR coalesce(lag(twice, 2) OVER o, false) AS covered
      FROM k WINDOW o AS (PARTITION BY rid ORDER BY i)),
r AS (SELECT rid, count(*) FILTER (WHERE covered) AS n_repeat_words FROM c GROUP BY rid),
m AS (SELECT doc_id, len(ws) AS n_words, CAST(length(array_to_string(ws, '')) AS BIGINT) AS word_chars,
             CAST(len(regexp_extract_all(t, '[#*$%&|<>]')) AS BIGINT) AS n_symbols,
             len(ls) - len(list_distinct(ls)) AS n_dup_lines, coalesce(n_repeat_words, 0) AS n_repeat_words, len(ls) AS n_lines
      FROM w LEFT JOIN r USING (rid)),
b AS (SELECT *, CAST({bits} AS BIGINT) AS failed_bits FROM m)
SELECT doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, (failed_bits & {mask_of(1)}) <> 0 AS base_failed,
       (failed_bits & {mask_of(2)}) = 0 AS kept, n_lines, failed_bits FROM b
"""


QUERIES = {"op9_quality_ledger": op9_quality_ledger}
ORACLES = {"op9_quality_ledger": ledger_sql()}
