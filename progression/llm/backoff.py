"""Stupid-backoff language-model scores from corpus-wide n-gram counts.

The corpus is taken in blocks of documents. A block's n-grams of all orders
are counted once, sorted by hash and sent, packed, to the hash ranges of the
count table; each range adds up its counts and answers every block with the
totals of the n-grams it asked for. Back at its block, each word position is
joined with the totals of its n-grams and contexts, and log scores are summed
per document. By default a document is scored by the counts of all others
(its own are taken off), else every n-gram of it would count as seen.

Score of a word: count of the longest seen n-gram that ends with it over the
count of its context, times ``alpha`` for each order given up; a word seen
nowhere else counts as ``alpha`` of one occurrence.

``score`` is this with the tables packed: one row holds a block's share of a
hash range, so counts, join and answers take a fraction of the shuffle that a
row for each n-gram takes. ``score_rows`` is the same plan with a row for each
n-gram and nothing but DataFrame operations; it gives the same scores.

The two passes over ``docs`` must see the same rows in the same partitions, as
any table or file does; a block whose n-grams changed in between raises.
Words are lower-cased (A-Z) runs without ASCII blanks. Defined cases: null or
empty texts have no words and score 0; repeated rows are documents of their
own; an empty table gives an empty result; extra columns are ignored; a very
long text is a block of its own and takes about 150 bytes of a worker a word.
"""

from __future__ import annotations

import math
from collections.abc import Callable, Iterator
from functools import reduce

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from progression.functions.shipping import ship
from progression.llm.joining import answer
from progression.llm.kernel import SPACE_WORDS, U, chunks, gaps, grams, pack, ungaps, unpack, words
from progression.llm.shared import BLANK_CLASS, keep, lower_ascii, materialise, parts_for, scratch, swept, table

ORDER = 3
ALPHA = 0.4
#: Words in a block at which it is closed.
BLOCK_WORDS = 1_500_000
#: Input bytes for each hash range of the count table, at least.
RANGE_BYTES = 8 << 20
#: Most ranges of last words that ``score_rows`` counts one after the other, and most shares of the documents that it scores so.
RANGES, SHARES = 6, 16
#: Words in the corpus for each of these passes, at least.
PASS_WORDS = 100_000
#: Words of a file are written as places in a list of them, up to this size of the list.
DICTIONARY_BYTES = 16 << 20


def _blocks(batches: Iterator[pa.RecordBatch], block_words: int):
    """Blocks of documents: number, document ids (Arrow), word hashes, first word of each document."""
    from pyspark import TaskContext

    serial = TaskContext.get().partitionId() << 32
    ids, held, counts, total = [], [], [], 0
    for batch in batches:
        for at, to, data, offsets in chunks(batch.column(1)):
            hashes, _, _, first = words(data, offsets, SPACE_WORDS)
            ids.append(batch.column(0)[at:to])
            held.append(hashes)
            counts.append(np.diff(first))
            total += len(hashes)
            if total >= block_words:
                yield serial, pa.concat_arrays(ids), np.concatenate(held), np.concatenate([[0], np.cumsum(np.concatenate(counts))])
                ids, held, counts, total, serial = [], [], [], 0, serial + 1
    if ids:
        yield serial, pa.concat_arrays(ids), np.concatenate(held), np.concatenate([[0], np.cumsum(np.concatenate(counts))])


def _keys(hashes: np.ndarray, first: np.ndarray, order: int) -> np.ndarray:
    """Hashes of the block's n-grams, order after order, in text order."""
    return np.concatenate([grams(hashes, first, n)[0] for n in range(1, order + 1)])


def _runs(ranked: np.ndarray) -> np.ndarray:
    fresh = np.ones(len(ranked), bool)
    fresh[1:] = ranked[1:] != ranked[:-1]
    return fresh


def ask(docs: DataFrame, ranges: int, order: int = ORDER, block_words: int = BLOCK_WORDS) -> DataFrame:
    """``part, block, n, keys, counts``: each block's distinct n-grams by hash range."""

    def emit(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for block, _, hashes, first in _blocks(batches, block_words):
            ranked = np.sort(_keys(hashes, first, order))
            at = np.flatnonzero(_runs(ranked))
            keys, counts = ranked[at], np.diff(np.append(at, len(ranked))).astype(np.uint32)
            cuts = np.searchsorted((keys >> U(32)) * U(ranges) >> U(32), np.arange(ranges + 1))
            rows = [(k, block, int(b - a), gaps(keys[a:b]), pack(counts[a:b])) for k, (a, b) in enumerate(zip(cuts[:-1], cuts[1:], strict=True)) if b > a]
            if rows:
                kinds = (pa.int64(), pa.int64(), pa.int64(), pa.binary(), pa.binary())
                yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows, strict=True), kinds, strict=True)], names=["part", "block", "n", "keys", "counts"])

    return docs.mapInArrow(emit, "part long, block long, n long, keys binary, counts binary")


def streams(docs: DataFrame, block_words: int = BLOCK_WORDS) -> DataFrame:
    """``block, ids, known, lengths, n_docs, n_words, n_distinct, distinct, places``: the blocks' words, packed."""

    def emit(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for block, ids, hashes, first in _blocks(batches, block_words):
            order = np.argsort(hashes)
            fresh = _runs(hashes[order])
            place = np.empty(len(hashes), np.uint32)
            place[order] = np.cumsum(fresh) - 1
            distinct = hashes[order][fresh]
            known = np.asarray(ids.is_valid()).astype(np.uint8)
            numbers = ids.fill_null(0).to_numpy()
            row = {"block": block, "ids": pack(numbers), "known": pack(known), "lengths": pack(np.diff(first)), "n_docs": len(ids), "n_words": len(hashes), "n_distinct": len(distinct), "distinct": gaps(distinct), "places": pack(place)}
            yield pa.RecordBatch.from_pylist([row])

    return docs.mapInArrow(emit, "block long, ids binary, known binary, lengths binary, n_docs long, n_words long, n_distinct long, distinct binary, places binary")


def score_block(hashes: np.ndarray, first: np.ndarray, totals: np.ndarray, order: int, alpha: float, leave_out: bool) -> dict[str, np.ndarray]:
    """Per document: log score without the corpus size, words scored by each order, words seen nowhere else.

    ``totals`` are the corpus counts of the block's distinct n-grams in hash order.
    """
    keys = _keys(hashes, first, order)
    rank = np.argsort(keys)
    fresh = _runs(keys[rank])
    if fresh.sum() != len(totals):
        raise RuntimeError("the documents changed between the two passes")
    index = np.empty(len(keys), np.int64)
    index[rank] = np.cumsum(fresh) - 1
    n, docs = len(hashes), len(first) - 1
    doc = np.repeat(np.arange(docs), np.diff(first))
    inside = np.arange(n) - first[:-1][doc]
    seen = np.zeros((order + 1, n), np.int64)
    at = 0
    for k in range(1, order + 1):
        ends = np.flatnonzero(inside >= k - 1)
        own = index[at : at + len(ends)]
        at += len(ends)
        count = totals[own]
        if leave_out:
            pair = (doc[ends].astype(U) << U(32)) | own.astype(U)
            by = np.argsort(pair)
            new = _runs(pair[by])
            size = np.diff(np.append(np.flatnonzero(new), len(by)))
            mine = np.empty(len(by), np.int64)
            mine[by] = size[np.cumsum(new) - 1]
            count = count - mine
        seen[k, ends] = count
    full = np.minimum(inside + 1, order)
    used = np.zeros(n, np.int64)
    for k in range(1, order + 1):
        used[(seen[k] > 0) & (inside >= k - 1)] = k
    log = (full - np.maximum(used, 1)) * np.log(alpha)
    log[used == 0] += np.log(alpha)
    hit = np.flatnonzero(used)
    log[hit] += np.log(seen[used[hit], hit])
    deep = np.flatnonzero(used > 1)
    log[deep] -= np.log(seen[used[deep] - 1, deep - 1])
    add = lambda x: np.bincount(doc, x, docs)
    out = {"partial": add(log), "n_unseen": add(used == 0).astype(np.int64)}
    return out | {f"n_order{k}": add(used == k).astype(np.int64) for k in range(1, order + 1)}


def score(docs: DataFrame, order: int = ORDER, alpha: float = ALPHA, leave_out: bool = True, block_words: int = BLOCK_WORDS) -> DataFrame:
    """``doc_id, n_words, n_order1.., n_unseen, log_score`` of every document."""
    ship(docs.sparkSession)
    body = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    totals = answer(ask(body, parts_for(docs.sparkSession, 2, body, RANGE_BYTES), order, block_words))
    schema = "doc_id long, n_words long, partial double, n_unseen long, " + ", ".join(f"n_order{k} long" for k in range(1, order + 1))

    def judge(key: tuple, blocks: pd.DataFrame, replies: pd.DataFrame) -> pd.DataFrame:
        b = blocks.iloc[0]
        lengths = unpack(b.lengths, np.int64, b.n_docs)
        first = np.concatenate([[0], np.cumsum(lengths)])
        hashes = ungaps(b.distinct, b.n_distinct)[unpack(b.places, np.uint32, b.n_words)]
        replies = replies.sort_values("part")
        counts = np.concatenate([np.zeros(0, np.int64), *(unpack(t, np.uint64, n).astype(np.int64) for t, n in zip(replies.totals, replies.n, strict=True))])
        found = score_block(hashes, first, counts, order, alpha, leave_out)
        known = unpack(b.known, np.uint8, b.n_docs).astype(bool)
        ids = pd.array(unpack(b.ids, np.int64, b.n_docs), dtype="Int64")
        ids[~known] = pd.NA
        return pd.DataFrame({"doc_id": ids, "n_words": lengths} | found)

    told = streams(body, block_words).groupBy("block").cogroup(totals.groupBy("block")).applyInPandas(judge, schema)
    told = materialise(told, "scores")
    size = told.agg(F.coalesce(F.sum("n_words"), F.lit(0)).alias("_size"))
    others = F.greatest(F.col("_size") - (F.col("n_words") if leave_out else F.lit(0)), F.lit(1))
    log_score = F.col("partial") - (F.col("n_order1") + F.col("n_unseen")) * F.log(others)
    return told.crossJoin(F.broadcast(size)).select("doc_id", "n_words", *[f"n_order{k}" for k in range(1, order + 1)], "n_unseen", F.round(log_score, 4).alias("log_score"))


def gram_rows(texts: DataFrame, order: int, last: Callable[[Column], Column] | None = None) -> DataFrame:
    """``row, at, gram``: a row for each n-gram of hashed texts (``row, w``), or for those with the ``last`` words asked for; ``at`` is the last word's place times ``order``, and the words but one."""
    places = texts.select("row", "w", F.posexplode("w").alias("pos", "_word"))
    if last:
        places = places.where(last(F.col("_word")))
    places = places.select("row", "w", "pos", F.explode(F.array(*[F.lit(k) for k in range(1, order + 1)])).alias("k")).where("k <= pos + 1")
    gram = F.lit(None).cast("long")
    for k in range(1, order + 1):
        gram = F.when(F.col("k") == k, F.xxhash64(*[F.get("w", F.col("pos") - j) for j in range(k)], F.lit(k))).otherwise(gram)
    return places.select("row", (F.col("pos").cast("long") * order + F.col("k") - 1).alias("at"), gram.alias("gram"))


def gram_totals(texts: DataFrame, order: int, shared: bool, passes: int) -> DataFrame:
    """``gram, total`` of all n-grams, or of those ``shared`` by several documents, counted one range of last words after the other."""
    ranges = []
    for turn in range(passes):
        rows = gram_rows(texts, order, lambda word, turn=turn: F.pmod(word, F.lit(passes)) == turn)
        found = rows.groupBy("gram").agg(F.count("*").alias("total"), F.min("row").alias("_first"), F.max("row").alias("_last"))
        ranges.append(materialise((found.where("_first < _last") if shared else found).select("gram", "total"), "totals"))
    return reduce(DataFrame.union, ranges)


def row_scores(texts: DataFrame, totals: DataFrame, order: int, alpha: float, leave_out: bool) -> DataFrame:
    """``row, partial, u1.., deep`` of the texts with an n-gram in ``totals``.

    ``partial`` is the log score, without the corpus size, of words that some
    n-gram in ``totals`` ends with; ``deep`` is how many words the longest
    n-grams of all those have in total.
    """
    # All that follows the join is per document, so one exchange by document serves it.
    met = gram_rows(texts, order).join(totals.hint("shuffle_hash"), "gram").repartition("row")
    own = F.count("*").over(Window.partitionBy("gram", "row")) if leave_out else F.lit(0)
    seen = met.select("row", F.expr(f"at div {order}").alias("pos"), (F.col("at") % order + 1).alias("k"), (F.col("total") - own).alias("seen"))
    counted = seen.groupBy("row", "pos").agg(*[F.max(F.when(F.col("k") == k, F.col("seen"))).alias(f"c{k}") for k in range(1, order + 1)])
    before = Window.partitionBy("row").orderBy("pos")
    used = F.lit(0)
    for k in range(1, order + 1):
        used = F.when(F.coalesce(F.col(f"c{k}"), F.lit(0)) > 0, F.lit(k)).otherwise(used)
    # Where a longer n-gram is used its context is seen too, so the row before is that of the word before.
    ranked = counted.select("row", "pos", used.alias("used"), *[f"c{k}" for k in range(1, order + 1)], *[F.lag(f"c{k}").over(before).alias(f"b{k}") for k in range(1, order)])
    log = F.when(F.col("used") == 1, F.log(F.col("c1").cast("double")))
    for k in range(2, order + 1):
        log = log.when(F.col("used") == k, F.log(F.col(f"c{k}").cast("double")) - F.log(F.col(f"b{k - 1}").cast("double")))
    deep = F.least(F.col("pos") + 1, F.lit(order))
    value = (deep - F.col("used")) * math.log(alpha) + log
    return ranked.where("used > 0").groupBy("row").agg(F.sum(value).alias("partial"), *[F.count_if(F.col("used") == k).alias(f"u{k}") for k in range(1, order + 1)], F.sum(deep).alias("deep"))


def score_rows(docs: DataFrame, order: int = ORDER, alpha: float = ALPHA, leave_out: bool = True, pass_words: int = PASS_WORDS) -> DataFrame:
    """``score`` with a row for each n-gram: counts by hash, joined to exploded n-grams, summed for each document.

    Not all rows are on disk at a time: n-grams are counted one range of last
    words after the other, and documents joined back to the counts one share after
    the other, each a fixed part of the input. With ``leave_out``, only n-grams
    of several documents have a count left, so others are not kept. Counts are
    summed before they are shuffled, and the join back to them is one of many
    rows to one, which the engine splits where a key is hot.
    """
    spark = docs.sparkSession
    hashed = F.transform(F.array_remove(F.split(lower_ascii(F.coalesce(F.col("text").cast("string"), F.lit(""))), BLANK_CLASS), ""), lambda x: F.xxhash64(x))
    with scratch(spark), swept(spark):
        texts = docs.select(F.monotonically_increasing_id().alias("row"), F.col("doc_id").cast("long").alias("doc_id"), hashed.alias("w")).withColumn("n", F.size("w").cast("long"))
        texts = materialise(texts, "hashed", **{"parquet.dictionary.page.size": DICTIONARY_BYTES})
        size = texts.agg(F.coalesce(F.sum("n"), F.lit(0))).first()[0]
        ranges, shares = (max(1, min(most, -(-size // pass_words))) for most in (RANGES, SHARES))
        totals = gram_totals(texts, order, leave_out, ranges)
        told = [materialise(row_scores(texts.where(F.pmod(F.xxhash64("row"), F.lit(shares)) == turn), totals, order, alpha, leave_out), "told") for turn in range(shares)]
        rows = texts.select("row", "doc_id", "n").join(reduce(DataFrame.union, told), "row", "left")
        none = lambda c: F.coalesce(c, F.lit(0))
        used = [none(f"u{k}") for k in range(1, order + 1)]
        unseen = F.col("n") - sum(used[1:], used[0])
        # Words from the last one of the first n-gram on have all orders, those before it one for each word.
        start = F.least(F.col("n"), F.lit(order - 1))
        deep = (F.col("n") - start) * order + (start * (start + 1) / 2).cast("long") - none("deep")
        others = F.greatest(F.lit(size) - (F.col("n") if leave_out else F.lit(0)), F.lit(1))
        score = none("partial") + deep * math.log(alpha) - (used[0] + unseen) * F.log(others.cast("double"))
        found = rows.select("doc_id", F.col("n").alias("n_words"), *[u.alias(f"n_order{k}") for k, u in enumerate(used, 1)], unseen.alias("n_unseen"), F.round(score, 4).alias("log_score"))
        return keep(found, "row-scores")


def op1_backoff_scores(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All documents, each scored by the trigram counts of all others."""
    return score(table(spark, sf_dir, "documents"))


def score_sql(order: int = ORDER, alpha: float = ALPHA) -> str:
    """The same scores in DuckDB SQL."""
    gram = lambda k: "[" + ", ".join(f"lag(w, {j}) OVER o" if j else "w" for j in range(k - 1, -1, -1)) + "]"
    cte = [
        "d AS (SELECT row_number() OVER () AS rid, doc_id, translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') AS t FROM documents)",
        "s AS (SELECT rid, doc_id, [x FOR x IN string_split_regex(t, '[\\x20\\x09-\\x0D]+') IF x <> ''] AS ws FROM d)",
        "p AS (SELECT rid, unnest(ws) AS w, generate_subscripts(ws, 1) AS i FROM s)",
        "g AS (SELECT rid, i, " + ", ".join(f"CASE WHEN i >= {k} THEN {gram(k)} END AS g{k}" for k in range(1, order + 1)) + " FROM p WINDOW o AS (PARTITION BY rid ORDER BY i))",
        "c AS (SELECT rid, i, " + ", ".join(f"CASE WHEN g{k} IS NULL THEN 0 ELSE count(*) OVER (PARTITION BY g{k}) - count(*) OVER (PARTITION BY rid, g{k}) END AS c{k}" for k in range(1, order + 1)) + " FROM g)",
        "u AS (SELECT *, CASE " + " ".join(f"WHEN c{k} > 0 THEN {k}" for k in range(order, 0, -1)) + f" ELSE 0 END AS used, least(i, {order}) AS deep, " + ", ".join(f"lag(c{k}) OVER (PARTITION BY rid ORDER BY i) AS b{k}" for k in range(1, order)) + " FROM c)",
        f"l AS (SELECT rid, used, (deep - greatest(used, 1)) * ln({alpha}) + CASE used WHEN 0 THEN ln({alpha}) WHEN 1 THEN ln(c1) "
        + " ".join(f"WHEN {k} THEN ln(c{k}) - ln(b{k - 1})" for k in range(2, order + 1))
        + " END AS v FROM u)",
        "t AS (SELECT rid, sum(v) AS partial, " + ", ".join(f"count(*) FILTER (WHERE used = {k}) AS n{k}" for k in range(order + 1)) + " FROM l GROUP BY rid)",
        "z AS (SELECT coalesce(sum(len(ws)), 0) AS size FROM s)",
    ]
    return (
        "WITH " + ",\n".join(cte) + "\nSELECT doc_id, CAST(len(ws) AS BIGINT) AS n_words, " + ", ".join(f"coalesce(n{k}, 0) AS n_order{k}" for k in range(1, order + 1))
        + ", coalesce(n0, 0) AS n_unseen, round(coalesce(partial, 0) - (coalesce(n0, 0) + coalesce(n1, 0)) * ln(greatest(size - len(ws), 1)), 4) AS log_score FROM s LEFT JOIN t USING (rid), z"
    )


def backoff_by_rows(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The same scores with a row for each n-gram."""
    return score_rows(table(spark, sf_dir, "documents"))


QUERIES = {"op1_backoff_scores": op1_backoff_scores, "backoff_by_rows": backoff_by_rows}
ORACLES = {"op1_backoff_scores": score_sql(), "backoff_by_rows": score_sql()}
